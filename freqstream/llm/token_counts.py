"""Token counts by the whole-token shortcut.

A pre-token that is a vocabulary string proven to encode alone counts as one token by a lookup; only the rest is
merged. The proof is made offline, once per vocabulary: every string is merged from its bytes by the file's merge
list, and is *whole* if it comes back as one token. When all strings are whole, the order of the token numbers
alone drives the merges: the parts inside a token that no merge has crossed are those that it has when encoded
alone, so any two neighbours that spell a token are the two that its merge rule names. Then a rank-driven merger gives
the list-driven result. If one string is not whole, all merging is left to the library.
"""

from __future__ import annotations

import json
import re
from collections.abc import Iterator
from functools import lru_cache

import pyarrow as pa
import tiktoken
from pyspark.sql import DataFrame
from tokenizers import Tokenizer

from .common import FORGET, enter, slices

#: The vocabulary's mark of a word's end, and a byte that no UTF-8 text holds, which stands for it.
END, END_BYTE = "</w>", b"\xff"
#: Characters for which this module's own splitting equals the library's: no marks to compose, one lower case each,
#: and digits that are single pre-tokens. Other chunks go to the library.
PLAIN = re.compile(r"[!-~¡-±´-¸º»¿-ÿ]+")
PIECES = re.compile(r"'s|'t|'re|'ve|'m|'ll|'d|[^\W\d_]+|\d|(?:[^\w\s]|_)+")
#: Separators that str.split() knows and the library's white space does not.
ODD_SPACE = re.compile("[\x1c-\x1f]")
#: Entries a worker's memory of chunks may hold before it is emptied.
CACHE = 300_000


def _byte_symbols() -> dict[str, int]:
    """The printable stand-in of each byte in byte-level vocabularies."""
    shown = [*range(33, 127), *range(161, 173), *range(174, 256)]
    hidden = [b for b in range(256) if b not in set(shown)]
    return {chr(b): b for b in shown} | {chr(256 + i): b for i, b in enumerate(hidden)}


def _merged(symbols: list[str], ranks: dict[tuple[str, str], int]) -> list[str]:
    while len(symbols) > 1:
        pairs = list(zip(symbols, symbols[1:]))
        best = min(pairs, key=lambda p: ranks.get(p, 1 << 60))
        if best not in ranks:
            break
        out, i = [], 0
        while i < len(symbols):
            if i + 1 < len(symbols) and (symbols[i], symbols[i + 1]) == best:
                out.append(symbols[i] + symbols[i + 1])
                i += 2
            else:
                out.append(symbols[i])
                i += 1
        symbols = out
    return symbols


def prove_whole(path: str) -> tuple[set[str], bool]:
    """The vocabulary strings that encode alone as one token, and whether the rank-driven merger is proven."""
    with open(path) as f:
        spec = json.load(f)
    vocab, merges = spec["model"]["vocab"], spec["model"]["merges"]
    ranks = {tuple(m if isinstance(m, list) else m.split(" ")): i for i, m in enumerate(merges)}
    whole = set()
    for token in vocab:
        body = token.removesuffix(END)
        symbols = list(body)
        if token != body and symbols:
            symbols[-1] += END
        if symbols and _merged(symbols, ranks) == [token]:
            whole.add(token)
    ordered = all(vocab.get(a + b, -1) == len(vocab) - len(merges) + i for (a, b), i in ranks.items())
    special = {x["content"] for x in spec["added_tokens"]}
    return whole, ordered and whole >= set(vocab) - special


class Encoder:
    """Token ids of white-space-free chunks and of whole texts, equal to the library's default encoding."""

    def __init__(self, path: str, whole: set[str], ranked: bool) -> None:
        self.library = Tokenizer.from_file(path)
        self.library.no_truncation()
        self.library.no_padding()
        with open(path) as f:
            spec = json.load(f)
        self.special = [x["content"] for x in spec["added_tokens"]]
        byte = _byte_symbols()
        vocab = spec["model"]["vocab"]
        spelled = {bytes(byte[c] for c in t.removesuffix(END)) + END_BYTE * t.endswith(END): i for t, i in vocab.items()}
        self.whole = {b: i for t, i in vocab.items() if t in whole and t.endswith(END) and (b := bytes(byte[c] for c in t.removesuffix(END)).decode("utf-8", "replace"))}
        self.merge = tiktoken.Encoding("ranks", pat_str=r"\S+", mergeable_ranks=spelled, special_tokens={})._encode_single_piece if ranked else None
        self.pieces: dict[str, list[int]] = {}

    def _piece(self, piece: str) -> list[int]:
        """Ids of one lower-case pre-token."""
        one = self.whole.get(piece)
        if one is not None:
            return [one]
        ids = self.pieces.get(piece)
        if ids is None:
            if len(self.pieces) >= CACHE:
                self.pieces.clear()
            ids = self.pieces[piece] = self.merge(piece.encode() + END_BYTE)
        return ids

    def chunk(self, chunk: str) -> list[int]:
        if self.merge is None or not PLAIN.fullmatch(chunk):
            return self.library.encode(chunk, add_special_tokens=False).ids
        return [i for p in PIECES.findall(chunk.lower()) for i in self._piece(p)]

    def must_be_whole(self, text: str) -> bool:
        """Whether the text has to be encoded in one go: it holds a special string or an odd separator."""
        return any(s in text for s in self.special) or ODD_SPACE.search(text) is not None


class _Lengths(dict):
    def __init__(self, encoder: Encoder) -> None:
        self.encoder = encoder

    def __missing__(self, chunk: str) -> int:
        if len(self) >= CACHE:
            self.clear()
        n = self[chunk] = len(self.encoder.chunk(chunk))
        return n


class _Ids(_Lengths):
    def __missing__(self, chunk: str) -> bytes:
        if len(self) >= CACHE:
            self.clear()
        packed = self[chunk] = b"".join(i.to_bytes(4, "little") for i in self.encoder.chunk(chunk))
        return packed


@lru_cache(maxsize=2)
def _worker(path: str, ranked: bool, whole: frozenset[str]) -> tuple[Encoder, _Lengths, _Ids]:
    encoder = Encoder(path, set(whole), ranked)
    return encoder, _Lengths(encoder), _Ids(encoder)


FORGET["tokens"] = _worker.cache_clear


@lru_cache(maxsize=2)
def proof(path: str) -> tuple[frozenset[str], bool]:
    whole, ranked = prove_whole(path)
    return frozenset(whole), ranked


def worker(path: str) -> tuple[Encoder, _Lengths, _Ids]:
    """This process's encoder with its memories of chunk lengths and of packed chunk ids."""
    whole, ranked = proof(path)
    return _worker(path, ranked, whole)


def packed_ids(text: str | None, path: str) -> bytes:
    """The text's ids as little-endian unsigned 32-bit numbers."""
    encoder, _, ids = worker(path)
    if not text:
        return b""
    if encoder.must_be_whole(text):
        return b"".join(i.to_bytes(4, "little") for i in encoder.library.encode(text, add_special_tokens=False).ids)
    return b"".join(map(ids.__getitem__, text.split()))


def count_tokens(docs: DataFrame, path: str, limit: int = 2048) -> DataFrame:
    """``(doc_id, n_bytes, n_tokens, over_limit)`` of every text of ``docs(doc_id, text)``.

    One narrow stage: nothing is shuffled. A null text counts as empty: 0 bytes, 0 tokens. Null and repeated ids
    give a row each; other columns are ignored whatever their names; an empty table gives an empty result.
    """

    def run(batches: Iterator[pa.RecordBatch]) -> Iterator[pa.RecordBatch]:
        enter("tokens")
        encoder, lengths, _ = worker(path)
        for batch in slices(batches):
            n_bytes, n_tokens = [], []
            for text in batch.column("text").to_pylist():
                text = text or ""
                n_bytes.append(len(text.encode()))
                whole = encoder.must_be_whole(text)
                n_tokens.append(len(encoder.library.encode(text, add_special_tokens=False).ids) if whole else sum(map(lengths.__getitem__, text.split())))
            yield pa.RecordBatch.from_pydict({"doc_id": batch.column("doc_id"), "n_bytes": pa.array(n_bytes, pa.int64()), "n_tokens": pa.array(n_tokens, pa.int64()), "over_limit": pa.array([n > limit for n in n_tokens], pa.bool_())})

    return docs.selectExpr("cast(doc_id as long) doc_id", "text").mapInArrow(run, "doc_id long, n_bytes long, n_tokens long, over_limit boolean")
