"""The registered queries as DuckDB SQL, put together from a few common parts."""

from __future__ import annotations

from .workloads import CUTOFFS, EPOCHS, SHARES

EN = "SELECT doc_id, text FROM documents WHERE lang = 'en'"
SOURCE = "CAST(regexp_extract(source, '([0-9]+)$', 1) AS INTEGER)"
EN_SMALL = f"{EN} AND {SOURCE} % 5 = 0"
TRAIN = f"{EN} AND doc_id % 20 <> 7"
TESTS = {
    "held": f"{EN} AND doc_id % 20 = 7",
    "test": "SELECT item_id AS doc_id, text FROM benchmark WHERE item_id % 2 = 1",
    "conv": "SELECT conv_id * 16777216 + turn AS doc_id, text FROM conversations",
}
DEV = "SELECT item_id AS doc_id, text FROM benchmark WHERE item_id % 2 = 0"


def lines(docs: str, p: str = "") -> str:
    """CTEs ``{p}toks(doc_id, line_no, w)``."""
    return f"""{p}lines AS (SELECT doc_id, unnest(string_split(lower(text), chr(10))) AS line, generate_subscripts(string_split(lower(text), chr(10)), 1) - 1 AS line_no FROM ({docs}) AS d),
{p}toks AS (SELECT doc_id, line_no, list_filter(regexp_split_to_array(line, '[ \\t\\r\\f]+'), lambda x: x <> '') AS w FROM {p}lines)"""


def grams(docs: str, orders: list[int], p: str = "") -> str:
    """CTEs up to ``{p}ng(n, doc_id, line_no, start, ngram)``."""
    values = ", ".join(f"({n})" for n in orders)
    return f"""{lines(docs, p)},
{p}ng0 AS (SELECT o.n, doc_id, line_no, w, unnest(range(0, len(w) - o.n + 1)) AS start FROM {p}toks, (VALUES {values}) AS o(n) WHERE len(w) >= o.n),
{p}ng AS (SELECT n, doc_id, line_no, start, array_to_string(w[start + 1:start + n], ' ') AS ngram FROM {p}ng0)"""


def placed(stream: str = "ng", order: str = "doc_id, line_no, start", by: str = "n") -> str:
    part = f"PARTITION BY {by} " if by else ""
    return f"pl AS (SELECT *, row_number() OVER ({part}ORDER BY {order}) - 1 AS pos, count(*) OVER ({part}) AS total FROM {stream})"


def folded(keys: str, tail: str = "total // width") -> str:
    """CTEs from ``st(keys, total, width, ngram, pos)`` to ``kept(keys, ngram, freq, delta)``."""
    k = f"{keys}, total, width" if keys else "total, width"
    return f"""ec AS (SELECT {k}, ngram, pos // width + 1 AS epoch, count(*) AS c FROM st GROUP BY ALL),
gp AS (SELECT *, epoch - 1 - coalesce(sum(c) OVER (PARTITION BY {k}, ngram ORDER BY epoch ROWS BETWEEN UNBOUNDED PRECEDING AND 1 PRECEDING), 0) AS gap FROM ec),
fo AS (SELECT {k}, ngram, sum(c) AS s, max(gap) AS m, arg_max(epoch, gap * 1000000 + epoch) AS arg FROM gp GROUP BY ALL),
kept AS (SELECT {k}, ngram, CAST(s + m - arg + 1 AS BIGINT) AS freq, CAST(arg - 1 AS BIGINT) AS delta FROM fo WHERE s + m > {tail})"""


def exact(n: int) -> str:
    return f"WITH {grams(EN, [n])} SELECT n, ngram, count(*) AS freq FROM ng GROUP BY n, ngram"


def stream_counts(n: int, epochs: int, tail: str = "literal", support: tuple[int, int] | None = None) -> str:
    last = "total // width" if tail == "literal" else "(total + width - 1) // width"
    wanted = f" WHERE CAST(freq AS HUGEINT) * width * {support[1]} >= CAST(total AS HUGEINT) * (width * {support[0]} - {support[1]})" if support else ""
    return f"WITH {grams(EN, [n])}, {placed()}, st AS (SELECT *, greatest(1, total // {epochs}) AS width FROM pl), {folded('n', last)} SELECT n, ngram, freq, delta FROM kept{wanted}"


def pooled(orders: list[int], epochs: int) -> str:
    # Places inside a document are those of each order's own stream.
    at = "np AS (SELECT *, row_number() OVER (PARTITION BY n, doc_id ORDER BY line_no, start) AS k FROM ng)"
    return f"WITH {grams(EN, orders)}, {at}, {placed('np', 'doc_id, k, n', '')}, st AS (SELECT *, greatest(1, total // {epochs}) AS width FROM pl), {folded('')} SELECT array_length(string_split(ngram, ' ')) AS n, ngram, freq, delta FROM kept"


def sharded(n: int, epochs: int, shards: int) -> str:
    return f"""WITH {grams(EN, [n])}, {placed()},
sh AS (SELECT ngram, total AS whole, greatest(1, total // {epochs}) AS width, (pos * {shards}) // total AS shard, pos FROM pl),
st AS (SELECT whole, shard, width, ngram, pos - (shard * whole + {shards - 1}) // {shards} AS pos, ((shard + 1) * whole + {shards - 1}) // {shards} - (shard * whole + {shards - 1}) // {shards} AS total FROM sh),
{folded('whole, shard')},
sizes AS (SELECT DISTINCT whole, shard, total, width FROM st),
allof AS (SELECT sum(total // width) AS bound FROM sizes),
me AS (SELECT whole, width, ngram, sum(freq) AS freq, sum(delta - total // width) AS over FROM kept GROUP BY ALL)
SELECT {n} AS n, ngram, CAST(freq AS BIGINT) AS freq, CAST(over + bound AS BIGINT) AS delta FROM me, allof WHERE freq + over + bound > whole // width"""


def compared(docs: str, n: int, epochs: tuple[int, ...], ks: str, scope: str = "list") -> str:
    """CTEs up to ``re(epochs, width, n, k, accuracy, rho, mse)``; ``ks`` selects ``(epochs, k)`` from ``kept``."""
    values = ", ".join(f"({e})" for e in epochs)
    again = "SELECT epochs, width, k, ngram, row_number() OVER (PARTITION BY epochs, k ORDER BY rs) AS rs, row_number() OVER (PARTITION BY epochs, k ORDER BY rt) AS rt, freq, truth FROM bo" if scope == "overlap" else "SELECT * FROM bo"
    return f"""{grams(docs, [n])}, {placed()},
tr AS (SELECT ngram, count(*) AS truth, row_number() OVER (ORDER BY count(*) DESC, ngram) AS rt, count(*) OVER () AS types FROM ng GROUP BY ngram),
st AS (SELECT pl.*, e.epochs, greatest(1, total // e.epochs) AS width FROM pl, (VALUES {values}) AS e(epochs)),
{folded('epochs, n')},
rk AS (SELECT *, row_number() OVER (PARTITION BY epochs ORDER BY freq DESC, ngram) AS rs FROM kept),
ks AS ({ks}),
bo AS (SELECT rk.epochs, rk.width, ks.k, rk.ngram, rs, rt, freq, truth FROM rk JOIN tr USING (ngram) JOIN ks ON ks.epochs = rk.epochs WHERE greatest(rs, rt) <= k),
b2 AS ({again}),
re AS (SELECT epochs, width, k, count(*) AS m, sum(CAST(rs - rt AS DOUBLE) * (rs - rt)) AS d2, avg(CAST(truth - freq AS DOUBLE) * (truth - freq)) AS mse FROM b2 GROUP BY ALL)"""


ACC = "round(m / least(k, (SELECT max(types) FROM tr))::DOUBLE, 6) AS accuracy, round(CASE WHEN m >= 2 THEN 1 - 6 * d2 / (m::DOUBLE * (m::DOUBLE * m - 1)) END, 6) AS rho, round(mse, 6) AS mse"


def epsilon_sweep(docs: str, n: int, scope: str = "list") -> str:
    return f"WITH {compared(docs, n, EPOCHS, 'SELECT epochs, count(*) AS k FROM kept GROUP BY epochs', scope)} SELECT epochs, width, {n} AS n, k AS produced, {ACC} FROM re"


def top_k_sweep(docs: str, n: int, epochs: int, shares: str) -> str:
    values = ", ".join(f"({round(s * 1000)})" for s in SHARES[shares])
    ks = f"SELECT DISTINCT epochs, greatest(1, c * s // 1000) AS k FROM (SELECT epochs, count(*) AS c FROM kept GROUP BY epochs), (VALUES {values}) AS v(s)"
    return f"WITH {compared(docs, n, (epochs,), ks)} SELECT {n} AS n, k, {ACC} FROM re"


def coverage(test: str, orders: tuple[int, ...] = (1, 2, 3, 5, 7)) -> str:
    values = ", ".join(f"({e})" for e in EPOCHS)
    return f"""WITH {grams(TRAIN, list(orders))}, {placed()},
st AS (SELECT pl.*, e.epochs, greatest(1, total // e.epochs) AS width FROM pl, (VALUES {values}) AS e(epochs)),
{folded('epochs, n')},
models AS (SELECT epochs, n, ngram FROM kept UNION ALL SELECT DISTINCT 0, n, ngram FROM ng),
{grams(TESTS[test], list(orders), 't')},
occ AS (SELECT n, ngram, count(*) AS c FROM tng GROUP BY ALL),
tot AS (SELECT n, sum(c) AS total FROM occ GROUP BY n),
settings AS (SELECT e.epochs, o.n FROM (VALUES (0), {values}) AS e(epochs), (VALUES {", ".join(f"({n})" for n in orders)}) AS o(n)),
hit AS (SELECT m.epochs, m.n, sum(c) AS found FROM models m JOIN occ USING (n, ngram) GROUP BY ALL)
SELECT n, epochs, CAST(total AS BIGINT) AS total, CAST(coalesce(found, 0) AS BIGINT) AS found, round(coalesce(found, 0) / total::DOUBLE, 6) AS recall FROM settings LEFT JOIN hit USING (epochs, n) JOIN tot USING (n)"""


def space_trace(n: int, epochs: int) -> str:
    """By its definition: a tuple is there before an epoch's cleaning if its last g is at least the epoch, and after it if above."""
    return f"""WITH {grams(EN, [n])}, {placed()}, st AS (SELECT *, greatest(1, total // {epochs}) AS width FROM pl),
ec AS (SELECT n, total, width, ngram, pos // width + 1 AS epoch, count(*) AS c FROM st GROUP BY ALL),
ru AS (SELECT *, sum(c) OVER w AS s, epoch - 1 - sum(c) OVER w + c AS gap, coalesce(lead(epoch) OVER w, 1000000000) AS nxt FROM ec WINDOW w AS (PARTITION BY ngram ORDER BY epoch)),
gs AS (SELECT *, s + max(gap) OVER (PARTITION BY ngram ORDER BY epoch) AS g FROM ru),
es AS (SELECT unnest(range(1, (SELECT max(total // width) FROM st) + 1)) AS e)
SELECT {n} AS n, e AS epoch, count(*) FILTER (WHERE g >= e) AS live_before, count(*) FILTER (WHERE g > e) AS live_after FROM es JOIN gs ON epoch <= e AND nxt > e GROUP BY e"""


def space_bound(n: int, epochs: int) -> str:
    return f"""WITH {grams(EN, [n])}, sz AS (SELECT count(*) AS length, greatest(1, count(*) // {epochs}) AS width FROM ng), tc AS ({space_trace(n, epochs)})
SELECT {n} AS n, width, length, (SELECT max(live_before) FROM tc) AS peak, round(width * greatest(1.0, ln(length / width::DOUBLE)), 4) AS bound FROM sz"""


def guarantees(select: str, before: str = "", width: int = 1000, support: tuple[int, int] = (1, 100)) -> str:
    """Violations of the promises by the stream counts with support over ``select``, which gives ``(ngram, major, minor)``."""
    head = f"{before}, " if before else ""
    big = "CAST({} AS HUGEINT)"
    up, down = support
    return f"""WITH {head}it AS ({select}), pl AS (SELECT ngram, row_number() OVER (ORDER BY major, minor) - 1 AS pos, count(*) OVER () AS total FROM it),
st AS (SELECT *, {width} AS width FROM pl), {folded('')},
wanted AS (SELECT ngram, freq, delta FROM kept WHERE {big.format('freq')} * {width} * {down} >= {big.format('total')} * ({width} * {up} - {down})),
tr AS (SELECT ngram, count(*) AS truth FROM it GROUP BY ngram),
un AS (SELECT (SELECT count(*) FROM it) AS total, w.freq, w.delta, coalesce(t.truth, 0) AS truth, t.truth IS NOT NULL AS is_true FROM tr t FULL JOIN wanted w USING (ngram))
SELECT 'no item above the support is lost' AS rule, count(*) FILTER (WHERE freq IS NULL AND is_true AND truth * {down} > {up} * total) AS violations FROM un
UNION ALL SELECT 'no item far below the support is returned', count(*) FILTER (WHERE freq IS NOT NULL AND truth * {down} * {width} < ({up} * {width} - {down}) * total) FROM un
UNION ALL SELECT 'the undercount is within the bound', count(*) FILTER (WHERE freq IS NOT NULL AND (truth - freq < 0 OR truth - freq > least(delta, total // {width}))) FROM un"""


def shard_grid(n: int, epochs: int, shards: tuple[int, ...] = (1, 2, 4, 8, 16)) -> str:
    truth = f"WITH {grams(EN, [n])} SELECT ngram, count(*) AS truth FROM ng GROUP BY ngram"
    return " UNION ALL ".join(f"SELECT {p} AS shards, count(*) AS produced, max(truth - freq) AS worst, CAST(sum(truth - freq) AS BIGINT) AS added FROM ({sharded(n, epochs, p)}) AS a JOIN ({truth}) AS b USING (ngram)" for p in shards)


def relfreq(n: int, epochs: int | None) -> str:
    counts = f"SELECT n, ngram, count(*) AS freq FROM ng GROUP BY ALL"
    if epochs is None:
        head = f"WITH {grams(EN, [n - 1, n])}, ct AS ({counts})"
    else:
        head = f"WITH {grams(EN, [n - 1, n])}, {placed()}, st AS (SELECT *, greatest(1, total // {epochs}) AS width FROM pl), {folded('n')}, ct AS (SELECT n, ngram, freq FROM kept)"
    words = "string_split(t.ngram, ' ')"
    return f"""{head}, top AS (SELECT array_to_string({words}[1:{n - 1}], ' ') AS context, {words}[{n}] AS word, t.freq FROM ct t WHERE t.n = {n})
SELECT context, word, round(top.freq / c.freq::DOUBLE, 6) AS p FROM top LEFT JOIN ct c ON c.n = {n - 1} AND c.ngram = top.context"""


def stream_feature(order: int, epochs: int, zero: str, sentence: bool = False) -> str:
    orders = list(range(1, order + 1))
    score = "x"
    if zero == "halve":
        score = "x * pow(0.5, avail - greatest(l, 1))"
    elif zero == "floor":
        # Each missing level halves what there is and adds log(1 / Z).
        score = "x * pow(0.5, avail - greatest(l, 1)) + ln(1 / z) * (2 - pow(0.5, avail - greatest(l, 1) - 1))"
        score = f"CASE WHEN avail > greatest(l, 1) THEN {score} ELSE x END"
    tail = "SELECT sent_id, round(sum(score), 5) AS score FROM sc GROUP BY sent_id" if sentence else "SELECT sent_id, pos AS \"at\", CAST(l AS INTEGER) AS matched, round(score, 6) AS score FROM sc"
    return f"""WITH {grams(TRAIN, orders)}, {placed()}, st AS (SELECT *, greatest(1, total // {epochs}) AS width FROM pl), {folded('n')},
zs AS (SELECT max(freq)::DOUBLE AS z FROM kept),
{lines(TESTS['held'], 't')},
ps AS (SELECT doc_id * 16777216 + line_no AS sent_id, w, unnest(range(0, len(w))) AS pos FROM ttoks WHERE len(w) > 0),
lv AS (SELECT sent_id, pos, unnest(range(1, least({order}, pos + 1) + 1)) AS j, w FROM ps),
lc AS (SELECT sent_id, pos, j, freq FROM (SELECT sent_id, pos, j, array_to_string(w[pos + 2 - j:pos + 1], ' ') AS ngram FROM lv) a LEFT JOIN kept k ON k.n = a.j AND k.ngram = a.ngram),
gp2 AS (SELECT sent_id, pos, max(j) AS avail, coalesce(min(j) FILTER (WHERE freq IS NULL) - 1, max(j)) AS l FROM lc GROUP BY ALL),
xs AS (SELECT sent_id, pos, avail, l, z, CASE WHEN l = 0 THEN ln(1 / z) ELSE sum(CASE WHEN j <= l THEN pow(0.5, l - j) * ln(freq / z) ELSE 0 END) END AS x FROM lc JOIN gp2 USING (sent_id, pos), zs GROUP BY sent_id, pos, avail, l, z),
sc AS (SELECT sent_id, pos, l, {score} AS score FROM xs)
{tail}"""


def cutoff_sweep(orders: tuple[int, ...] = (1, 2, 3, 4, 5)) -> str:
    values = ", ".join(f"({t})" for t in (1, *CUTOFFS))
    return f"WITH {grams(EN, list(orders))}, ct AS (SELECT n, ngram, count(*) AS freq FROM ng GROUP BY ALL) SELECT threshold, n, count(*) AS produced FROM ct, (VALUES {values}) AS v(threshold) WHERE freq >= threshold GROUP BY ALL"


#: Adjusted counts and discounts of orders 1 to 3 over ``ct(n, ngram, freq)``.
KN = """ad AS (SELECT n, ngram, freq AS a FROM ct WHERE n = 3 UNION ALL SELECT n - 1, substr(ngram, instr(ngram, ' ') + 1), count(*) FROM ct WHERE n > 1 GROUP BY ALL),
cc AS (SELECT n, (count(*) FILTER (WHERE a = 1))::DOUBLE AS c1, (count(*) FILTER (WHERE a = 2))::DOUBLE AS c2, (count(*) FILTER (WHERE a = 3))::DOUBLE AS c3, (count(*) FILTER (WHERE a = 4))::DOUBLE AS c4 FROM ad GROUP BY n),
dq AS (SELECT *, c1 / nullif(c1 + 2 * c2, 0) AS y FROM cc),
dr AS (SELECT *, 1 - 2 * y * c2 / nullif(c1, 0) AS r1, 2 - 3 * y * c3 / nullif(c2, 0) AS r2, 3 - 4 * y * c4 / nullif(c3, 0) AS r3 FROM dq),
dg AS (SELECT *, coalesce(least(c1, c2, c3, c4) > 0 AND r1 BETWEEN 0 AND 1 AND r2 BETWEEN 0 AND 2 AND r3 BETWEEN 0 AND 3, false) AS good, CASE WHEN y > 0 THEN y ELSE 0.5 END AS one FROM dr),
dd AS (SELECT n, CASE WHEN good THEN r1 ELSE one END AS d1, CASE WHEN good THEN r2 ELSE one END AS d2, CASE WHEN good THEN r3 ELSE one END AS d3 FROM dg)"""


def kn_discounts() -> str:
    return f"WITH {grams(EN, [1, 2, 3])}, ct AS (SELECT n, ngram, count(*) AS freq FROM ng GROUP BY ALL), {KN} SELECT n, round(d1, 6) AS d1, round(d2, 6) AS d2, round(d3, 6) AS d3 FROM dd"


def kn_trigram(epochs: int | None = None) -> str:
    """The trigram model of the small corpus, or of stream counts of all English documents."""
    if epochs is None:
        head = f"{grams(EN_SMALL, [1, 2, 3])}, ct AS (SELECT n, ngram, count(*) AS freq FROM ng GROUP BY ALL)"
    else:
        head = f"{grams(EN, [1, 2, 3])}, {placed()}, st AS (SELECT *, greatest(1, total // {epochs}) AS width FROM pl), {folded('n')}, ct AS (SELECT n, ngram, freq FROM kept)"

    def level(k: int) -> str:
        low = "1.0 / (SELECT count(*) + 1 FROM ad WHERE n = 1)" if k == 1 else f"coalesce(l.p, 0)"
        join = "" if k == 1 else f" LEFT JOIN p{k - 1} l ON l.ngram = substr(x.ngram, instr(x.ngram, ' ') + 1)"
        return f"""x{k} AS (SELECT ad.ngram, array_to_string(string_split(ad.ngram, ' ')[1:{k - 1}], ' ') AS context, a, least(CASE WHEN a = 1 THEN d1 WHEN a = 2 THEN d2 ELSE d3 END, a) AS d FROM ad JOIN dd USING (n) WHERE n = {k}),
w{k} AS (SELECT context, sum(a) AS total, sum(d) / sum(a) AS gamma FROM x{k} GROUP BY context),
p{k} AS (SELECT x.ngram, (x.a - x.d) / total + gamma * {low} AS p FROM x{k} x JOIN w{k} USING (context){join})"""

    return f"""WITH {head}, {KN}, {level(1)}, {level(2)}, {level(3)}
SELECT 1 AS n, p1.ngram, round(ln(p), 6) AS logp, round(ln(coalesce(gamma, 1)), 6) AS logbow FROM p1 LEFT JOIN w2 ON w2.context = p1.ngram
UNION ALL SELECT 2, p2.ngram, round(ln(p), 6), round(ln(coalesce(gamma, 1)), 6) FROM p2 LEFT JOIN w3 ON w3.context = p2.ngram
UNION ALL SELECT 3, ngram, round(ln(p), 6), 0.0 FROM p3
UNION ALL SELECT 1, '<unk>', round(ln((SELECT gamma FROM w1) / (SELECT count(*) + 1 FROM ad WHERE n = 1)), 6), 0.0"""


def corpus_statistics() -> str:
    docs = f"SELECT doc_id * 10 + {SOURCE} % 5 AS doc_id, text FROM documents WHERE lang = 'en'"
    return f"""WITH {grams(docs, [1])}, ct AS (SELECT 'C' || (doc_id % 10) AS corpus, ngram, count(*) AS a FROM ng GROUP BY ALL),
cc AS (SELECT corpus, sum(a) AS total, count(*) + 1 AS v, (count(*) FILTER (WHERE a = 1))::DOUBLE AS c1, (count(*) FILTER (WHERE a = 2))::DOUBLE AS c2, (count(*) FILTER (WHERE a = 3))::DOUBLE AS c3, (count(*) FILTER (WHERE a = 4))::DOUBLE AS c4 FROM ct GROUP BY corpus),
dd AS (SELECT *, 1 - 2 * c1 / (c1 + 2 * c2) * c2 / c1 AS d1, 2 - 3 * c1 / (c1 + 2 * c2) * c3 / c2 AS d2, 3 - 4 * c1 / (c1 + 2 * c2) * c4 / c3 AS d3 FROM cc),
xs AS (SELECT corpus, ngram, a, total, v, least(CASE WHEN a = 1 THEN d1 WHEN a = 2 THEN d2 ELSE d3 END, a) AS d FROM ct JOIN dd USING (corpus)),
gm AS (SELECT corpus, sum(d) / max(total) AS gamma FROM xs GROUP BY corpus),
lp AS (SELECT corpus, ngram, ln((a - d) / total + gamma / v) AS logp FROM xs JOIN gm USING (corpus)),
{grams(DEV, [1], 't')}, occ AS (SELECT ngram, count(*) AS c FROM tng GROUP BY ngram)
SELECT cc.corpus, CAST(total AS BIGINT) AS words, round(exp(-sum(logp * c) / sum(CASE WHEN logp IS NOT NULL THEN c ELSE 0 END)), 4) AS ppl, CAST(sum(CASE WHEN logp IS NOT NULL THEN c ELSE 0 END) AS BIGINT) AS scored, CAST(sum(CASE WHEN logp IS NULL THEN c ELSE 0 END) AS BIGINT) AS oov
FROM cc CROSS JOIN occ LEFT JOIN lp ON lp.corpus = cc.corpus AND lp.ngram = occ.ngram GROUP BY ALL"""


def kn_unigram_ppl() -> str:
    return f"""WITH {grams(EN, [1])}, ct AS (SELECT ngram, count(*) AS a FROM ng GROUP BY ngram),
cc AS (SELECT sum(a) AS total, count(*) + 1 AS v, (count(*) FILTER (WHERE a = 1))::DOUBLE AS c1, (count(*) FILTER (WHERE a = 2))::DOUBLE AS c2, (count(*) FILTER (WHERE a = 3))::DOUBLE AS c3, (count(*) FILTER (WHERE a = 4))::DOUBLE AS c4 FROM ct),
xs AS (SELECT ngram, a, total, v, least(CASE WHEN a = 1 THEN 1 - 2 * c1 / (c1 + 2 * c2) * c2 / c1 WHEN a = 2 THEN 2 - 3 * c1 / (c1 + 2 * c2) * c3 / c2 ELSE 3 - 4 * c1 / (c1 + 2 * c2) * c4 / c3 END, a) AS d FROM ct, cc),
lp AS (SELECT ngram, ln((a - d) / total + (SELECT sum(d) / max(total) FROM xs) / v) AS logp FROM xs),
{grams(DEV, [1], 't')}, occ AS (SELECT ngram, count(*) AS c FROM tng GROUP BY ngram)
SELECT round(exp(-sum(logp * c) / sum(CASE WHEN logp IS NOT NULL THEN c END)), 4) AS ppl, CAST(sum(CASE WHEN logp IS NOT NULL THEN c END) AS BIGINT) AS scored, CAST(sum(CASE WHEN logp IS NULL THEN c ELSE 0 END) AS BIGINT) AS oov FROM occ LEFT JOIN lp USING (ngram)"""


def _mixed(j: int) -> str:
    return f"((((sent_id % 1000003) * 7919 + k * 104729 + {j} * 611953) % 1000033) * 48271 % 2147483647)"


def _edit(words: str, seed: str, kind: str) -> str:
    at = f"(({seed}) % len({words}))"
    other = f"(({at} + len({words}) // 2) % len({words}))"
    upto, after = f"{words}[1:{at}]", f"{words}[{at} + 2:]"
    here = f"{words}[{at} + 1:{at} + 1]"
    swap = f"list_concat(list_concat({upto}, {words}[{at} + 2:{at} + 2]), list_concat({here}, {words}[{at} + 3:]))"
    return f"CASE WHEN {kind} = 0 THEN {swap} WHEN {kind} = 1 THEN list_concat({upto}, {after}) WHEN {kind} = 2 THEN list_concat(list_concat({upto}, {here}), list_concat({here}, {after})) ELSE list_concat(list_concat({upto}, {words}[{other} + 1:{other} + 1]), {after}) END"


def hypotheses() -> str:
    """CTEs up to ``hy(model, sent_id, hyp, ref)``."""
    return f"""{lines(TESTS['held'])},
se AS (SELECT doc_id * 16777216 + line_no AS sent_id, w, unnest(range(1, 9)) AS k FROM toks WHERE len(w) >= 3),
h1 AS (SELECT sent_id, k, w, {_edit('w', _mixed(1), f"({_mixed(2)} % 4)")} AS h FROM se),
hy AS (SELECT 'edit' || k AS model, sent_id, CASE WHEN k > 4 THEN {_edit('h', _mixed(3), f"({_mixed(4)} % 4)")} ELSE h END AS hyp, w AS ref FROM h1),
os AS (SELECT unnest([1, 2, 3, 4, 5]) AS n),
hg AS (SELECT model, sent_id, n, array_to_string(hyp[i + 1:i + n], ' ') AS g, count(*) AS h FROM (SELECT model, sent_id, n, hyp, unnest(range(0, len(hyp) - n + 1)) AS i FROM hy, os WHERE len(hyp) >= n) GROUP BY ALL),
rg AS (SELECT model, sent_id, n, array_to_string(ref[i + 1:i + n], ' ') AS g, count(*) AS r FROM (SELECT model, sent_id, n, ref, unnest(range(0, len(ref) - n + 1)) AS i FROM hy, os WHERE len(ref) >= n) GROUP BY ALL),
ov AS (SELECT model, sent_id, n, g, h, coalesce(r, 0) AS r FROM hg LEFT JOIN rg USING (model, sent_id, n, g)),
ln AS (SELECT model, sum(len(hyp)) AS c, sum(len(ref)) AS r FROM hy GROUP BY model)"""


def bleu() -> str:
    return f"""WITH {hypotheses()}, pn AS (SELECT model, n, sum(least(h, r)) AS m, sum(h) AS t FROM ov WHERE n <= 4 GROUP BY ALL)
SELECT model, round(CASE WHEN min(m) > 0 THEN CASE WHEN max(c) > max(r) THEN 1.0 ELSE exp(1 - max(r) / max(c)::DOUBLE) END * exp(sum(ln(m / t::DOUBLE)) / 4) ELSE 0.0 END, 6) AS bleu FROM pn JOIN ln USING (model) GROUP BY model"""


def nist() -> str:
    return f"""WITH {hypotheses()}, rc AS (SELECT model, n, g, sum(r) AS c FROM rg GROUP BY ALL), wh AS (SELECT model, sum(c) AS whole FROM rc WHERE n = 1 GROUP BY model),
inf AS (SELECT a.model, a.n, a.g, log2(CASE WHEN a.n = 1 THEN whole ELSE b.c END / a.c::DOUBLE) AS info FROM rc a JOIN wh USING (model) LEFT JOIN rc b ON b.model = a.model AND b.n = a.n - 1 AND b.g = array_to_string(string_split(a.g, ' ')[1:a.n - 1], ' ')),
sc AS (SELECT model, n, sum(least(h, r) * coalesce(info, 0)) / sum(h) AS s FROM ov LEFT JOIN inf USING (model, n, g) GROUP BY ALL)
SELECT model, round(sum(s) * exp(ln(0.5) / pow(ln(1.5), 2) * pow(ln(least(max(c) / max(r)::DOUBLE, 1.0)), 2)), 6) AS nist FROM sc JOIN ln USING (model) GROUP BY model"""


def bleu_and_nist() -> str:
    return f"SELECT model, bleu, nist FROM ({bleu()}) AS a JOIN ({nist()}) AS b USING (model)"


def items(select: str, n: int, epochs: int) -> str:
    """Stream counts over ``select``, which gives ``(ngram, major, minor)``."""
    return f"WITH ng AS ({select}), {placed('ng', 'major, minor', '')}, st AS (SELECT *, greatest(1, total // {epochs}) AS width FROM pl), {folded('')} SELECT {n} AS n, ngram, freq, delta FROM kept"


PARTS = "SELECT CAST(l_partkey AS VARCHAR) AS ngram, l_orderkey AS major, row_number() OVER (PARTITION BY l_orderkey ORDER BY l_linenumber, l_partkey) AS minor FROM lineitem"
PAIRS = """SELECT a.p || ' ' || b.p AS ngram, a.o AS major, row_number() OVER (PARTITION BY a.o ORDER BY a.p, b.p) AS minor
FROM (SELECT DISTINCT l_orderkey AS o, l_partkey AS p FROM lineitem) a JOIN (SELECT DISTINCT l_orderkey AS o, l_partkey AS p FROM lineitem) b ON a.o = b.o AND a.p < b.p"""
TRIGRAMS = """SELECT * FROM (SELECT event_type || ' ' || lead(event_type) OVER w || ' ' || lead(event_type, 2) OVER w AS ngram, user_id AS major, row_number() OVER w AS minor FROM events WINDOW w AS (PARTITION BY user_id ORDER BY ts, event_id)) WHERE ngram IS NOT NULL"""
SUPPLIERS = "SELECT CAST(l_suppkey % 100 AS VARCHAR) AS ngram, l_orderkey AS major, row_number() OVER (PARTITION BY l_orderkey ORDER BY l_linenumber, l_suppkey % 100) AS minor FROM lineitem"


def page_bigrams(epochs: int) -> str:
    text = "regexp_replace(regexp_replace(regexp_replace(html, '(?is)<script[^>]*>.*?</script>', ' ', 'g'), '(?is)<style[^>]*>.*?</style>', ' ', 'g'), '(?s)<[^>]*>', ' ', 'g')"
    for entity, plain in (("&lt;", "<"), ("&gt;", ">"), ("&quot;", '"'), ("&nbsp;", " "), ("&amp;", "&")):
        text = f"replace({text}, '{entity}', '{plain}')"
    docs = f"SELECT page_id AS doc_id, {text} AS text FROM pages"
    return f"WITH {grams(docs, [2])}, {placed()}, st AS (SELECT *, greatest(1, total // {epochs}) AS width FROM pl), {folded('n')} SELECT n, ngram, freq, delta FROM kept"


def skip_bigrams(skip: int, epochs: int) -> str:
    each = f"sk0 AS (SELECT doc_id, line_no, w, gap, unnest(range(0, len(w) - gap)) AS start FROM toks, (SELECT unnest(range(1, {skip} + 2)) AS gap) WHERE len(w) > gap), sk AS (SELECT 2 AS n, doc_id, line_no, start, gap, w[start + 1] || ' ' || w[start + 1 + gap] AS ngram FROM sk0)"
    return f"WITH {lines(EN)}, {each}, {placed('sk', 'doc_id, line_no, start, gap')}, st AS (SELECT *, greatest(1, total // {epochs}) AS width FROM pl), {folded('n')} SELECT n, ngram, freq, delta FROM kept"


def class_trigrams(known: int, epochs: int) -> str:
    classed = f"""uw AS (SELECT doc_id, line_no, unnest(w) AS word, generate_subscripts(w, 1) AS k FROM toks),
wr AS (SELECT word, row_number() OVER (ORDER BY count(*) DESC, word) AS r FROM uw GROUP BY word),
cw AS (SELECT doc_id, line_no, list(CASE WHEN r > {known} THEN '<' || substr(word, 1, 2) || '>' ELSE word END ORDER BY k) AS w FROM uw JOIN wr USING (word) GROUP BY ALL),
c0 AS (SELECT doc_id, line_no, w, unnest(range(0, len(w) - 2)) AS start FROM cw WHERE len(w) >= 3),
cg AS (SELECT 3 AS n, doc_id, line_no, start, array_to_string(w[start + 1:start + 3], ' ') AS ngram FROM c0)"""
    return f"WITH {lines(EN)}, {classed}, {placed('cg')}, st AS (SELECT *, greatest(1, total // {epochs}) AS width FROM pl), {folded('n')} SELECT n, ngram, freq, delta FROM kept"
