"""Quality rules from a suffix array over words.

All texts of a chunk share one suffix array: words are ranked within their document, and ranks of
prefixes of doubling length are refined only where still tied. The ranks of each level also give
longest common prefixes of suffix-array neighbours, by binary lifting. A suffix's longest repeat is
the larger of its two neighbouring values; those that the word before does not extend are maximal
repeats. The union of their spans gives the covered fraction, and the longest one the second limit.

Edge cases: null is an empty text (no words, hence base_failed); equal rows give equal results; a
text of one repeated word is covered whole, overlaps included; an empty table gives no rows.
"""

from __future__ import annotations

import numpy as np
from pyspark.sql import DataFrame
from pyspark.sql import functions as F

from rolegraph.llm.common import Texts, Words, load, map_texts, require_columns

_SYMBOL = np.zeros(256, np.int64)
_SYMBOL[list(b"#*$%&|<>")] = 1
_WORD_CHAR = np.ones(256, np.int64)
_WORD_CHAR[[32, 9, 10, 11, 12, 13]] = 0
_WORD_CHAR[128:192] = 0  # continuation bytes of UTF-8

SCHEMA = (
    "n_words long, word_chars long, n_symbols long, n_dup_lines long, n_repeat_words long, n_covered_words long, "
    "longest_repeat long, base_failed boolean, kept boolean"
)


def longest_repeats(words: Words) -> np.ndarray:
    """For each word, how many words from there on occur again elsewhere in the same document."""
    n = len(words.start)
    if not n:
        return np.zeros(0, np.int64)
    _, word = np.unique(words.hashes(), return_inverse=True)
    _, rank = np.unique(words.doc * np.int64(n + 1) + word, return_inverse=True)
    last = words.first[1:][words.doc]  # end of the document of each word
    rank = rank.astype(np.int32)  # a level is 4 bytes a word, and there are as many as the longest repeat has bits
    levels, k = [rank], 1
    tied = _tied(rank, np.arange(n))
    while len(tied):
        ahead = tied + k
        inside = ahead < last[tied]
        second = np.zeros(len(tied), np.int64)
        second[inside] = rank[ahead[inside]] + 1
        order = np.lexsort((second, rank[tied]))
        r, s = rank[tied][order], second[order]
        fresh = np.ones(len(tied), bool)
        fresh[1:] = r[1:] != r[:-1]
        split = fresh.copy()
        split[1:] |= s[1:] != s[:-1]
        # A rank counts the suffixes below its group, so groups split without touching others.
        place = np.arange(len(tied))
        offset = np.maximum.accumulate(np.where(split, place, 0)) - np.maximum.accumulate(np.where(fresh, place, 0))
        if k == 1:
            rank = _first_places(rank)
            levels[0] = rank
        rank = rank.copy()
        rank[tied[order]] = levels[-1][tied[order]] + offset
        levels.append(rank)
        tied = _tied(rank, tied)
        k *= 2
    if len(levels) == 1:
        return np.zeros(n, np.int64)
    sa = np.argsort(rank)
    a, b = sa[:-1].copy(), sa[1:].copy()
    same = words.doc[a] == words.doc[b]
    common = np.zeros(n - 1, np.int64)
    for level in reversed(range(len(levels))):
        step = 1 << level
        ok = same & (a < last[sa[:-1]]) & (b < last[sa[1:]])
        ok[ok] = levels[level][a[ok]] == levels[level][b[ok]]
        common[ok] += step
        a[ok] += step
        b[ok] += step
    found = np.zeros(n, np.int64)
    found[sa[1:]] = common
    found[sa[:-1]] = np.maximum(found[sa[:-1]], common)
    return found


def _first_places(rank: np.ndarray) -> np.ndarray:
    counts = np.bincount(rank)
    return (np.cumsum(counts) - counts).astype(np.int32)[rank]


def _tied(rank: np.ndarray, among: np.ndarray) -> np.ndarray:
    _, inverse, count = np.unique(rank[among], return_inverse=True, return_counts=True)
    return among[count[inverse] > 1]


def covered(words: Words, begin: np.ndarray, length: np.ndarray) -> np.ndarray:
    """Words of each document inside the union of spans."""
    n = len(words.start)
    edge = np.zeros(n + 1, np.int64)
    np.add.at(edge, begin, 1)
    np.add.at(edge, begin + length, -1)
    return np.bincount(words.doc[np.cumsum(edge[:-1]) > 0], minlength=len(words.count)) if n else np.zeros(len(words.count), np.int64)


def per_text(table: np.ndarray, texts: Texts) -> np.ndarray:
    total = np.zeros(len(texts.buf) + 1, np.int64)
    np.cumsum(table[texts.buf], out=total[1:])
    return total[texts.at[1:]] - total[texts.at[:-1]]


def duplicate_lines(text: bytes) -> int:
    lines = [x for x in text.split(b"\n") if x.split()]
    return len(lines) - len(set(lines))


def repetition_rules(
    docs: DataFrame,
    id_col: str = "doc_id",
    text_col: str = "text",
    window: int = 5,
    min_words: int = 10,
    base_percent: int = 20,
    repeat_words: int = 8,
    max_covered: float = 0.1,
    max_longest: int = 100,
    longest_part: float = 0.05,
    carry: list | None = None,
) -> DataFrame:
    """Per document: counts, base verdict and the verdict of the suffix-array limits.

    repeat_words: shortest maximal repeat that counts; max_covered: largest part of the words inside
    such repeats, below base_percent as such words lie in repeated windows too; max_longest: longest
    repeat allowed, in words; longest_part: the same as a part of the text, for repeats of more than repeat_words.
    """
    require_columns(docs, id_col, text_col)

    def kernel():
        def run(texts: Texts) -> dict:
            words = texts.words()
            repeat = longest_repeats(words)
            in_window = np.flatnonzero(repeat >= window)
            n_repeat = covered(words, in_window, np.full(len(in_window), window))
            ahead = np.zeros(len(repeat), bool)
            if len(repeat):
                ahead[1:] = (words.doc[1:] == words.doc[:-1]) & (repeat[:-1] > repeat[1:])
            maximal = np.flatnonzero((repeat >= repeat_words) & ~ahead)
            n_covered = covered(words, maximal, repeat[maximal])
            longest = np.zeros(texts.n, np.int64)
            np.maximum.at(longest, words.doc, repeat)
            n_words = words.count
            failed = (n_words < min_words) | (100 * n_repeat > base_percent * n_words)
            return {
                "n_words": n_words,
                "word_chars": per_text(_WORD_CHAR, texts),
                "n_symbols": per_text(_SYMBOL, texts),
                "n_dup_lines": np.array([duplicate_lines(texts.one(k)) for k in range(texts.n)], np.int64),
                "n_repeat_words": n_repeat,
                "n_covered_words": n_covered,
                "longest_repeat": longest,
                "base_failed": failed,
                "kept": ~failed & (n_covered <= max_covered * n_words) & (longest <= np.minimum(max_longest, np.maximum(repeat_words, longest_part * n_words))),
            }

        return run

    return map_texts(docs, kernel, SCHEMA, carry or [F.col(id_col).alias("doc_id")], text_col)


def op3_quality_rules(spark, sf_dir: str) -> DataFrame:
    return repetition_rules(load(spark, sf_dir, "documents"))
