"""Approximate n-gram frequency counting and the language-model measures built on it, as Spark plans."""
