"""Quality rules with suffix-array repetition.

Texts of a slice are one sequence of word codes. A suffix array by prefix doubling, kept within each
text, and the longest common prefixes of its neighbours give the maximal repeated substrings (in
words); their spans are joined, and the covered fraction and the longest repeat are limited.
"""

from __future__ import annotations

from collections.abc import Iterator

import numpy as np
import pyarrow as pa
from pyspark.sql import DataFrame, SparkSession

from .common import slices
from .textkernel import SPACES, word_bounds, word_hashes, windows

_SYMBOLS = np.zeros(256, bool)
_SYMBOLS[list(b"#*$%&|<>")] = True


def longest_repeats(codes: np.ndarray, first: np.ndarray) -> np.ndarray:
    """For each word, the length of the longest substring from it that occurs elsewhere in its text."""
    n = len(codes)
    if not n:
        return np.zeros(0, np.int64)
    text = np.repeat(np.arange(len(first) - 1), np.diff(first))
    left = np.repeat(first[1:], np.diff(first)) - np.arange(n)  # words to the text's end
    order = np.lexsort((codes, text))
    fresh = np.concatenate([[True], (codes[order][1:] != codes[order][:-1]) | (text[order][1:] != text[order][:-1])])
    # a rank is the first place of its group, so that splitting a group leaves all other ranks as they are
    rank = np.empty(n, np.int64)
    rank[order] = np.maximum.accumulate(np.where(fresh, np.arange(n), 0))
    ranks, step = [rank], 1
    live = np.flatnonzero(np.bincount(rank)[rank] > 1)
    while len(live):
        # only suffixes whose rank is shared are sorted on; one that has ended sorts first
        ahead = np.where(left[live] > step, rank[np.minimum(live + step, n - 1)] + 1, 0)
        by = np.lexsort((ahead, rank[live]))
        r, a = rank[live][by], ahead[by]
        group = np.concatenate([[True], r[1:] != r[:-1]])
        part = group | np.concatenate([[True], a[1:] != a[:-1]])
        place = np.arange(len(by))
        rank = rank.copy()
        rank[live[by]] += np.maximum.accumulate(np.where(part, place, 0)) - np.maximum.accumulate(np.where(group, place, 0))
        ranks.append(rank)
        step *= 2
        live = live[np.bincount(rank)[rank[live]] > 1]
    order = np.argsort(rank, kind="stable")
    i, j = order[:-1].copy(), order[1:].copy()
    common = np.zeros(n - 1, np.int64) if n > 1 else np.zeros(0, np.int64)
    same = text[i] == text[j]
    for level in range(len(ranks) - 1, -1, -1):
        ok = np.flatnonzero(same & (i < n) & (j < n))
        ok = ok[(text[i[ok]] == text[order[:-1][ok]]) & (text[j[ok]] == text[order[:-1][ok]])]
        width = 1 << level
        ok = ok[(ranks[level][i[ok]] == ranks[level][j[ok]]) & (left[i[ok]] >= width) & (left[j[ok]] >= width)]
        i[ok] += width
        j[ok] += width
        common[ok] += width
    out = np.zeros(n, np.int64)
    if n > 1:
        np.maximum.at(out, order[:-1], common)
        np.maximum.at(out, order[1:], common)
    return out


def repetition(docs: DataFrame, least: int = 10, most_covered: float = 0.3, most_repeat: int = 200, keep: bool = False) -> DataFrame:
    """Rule columns of each row of ``docs(doc_id, text)``; with ``keep`` the rows of ``docs`` that pass.

    Repeats of at least ``least`` words count. A text fails the method when they cover more than
    ``most_covered`` of its words, or one is longer than ``most_repeat`` words. A null or wordless
    text has no words and fails the base rule. Repeated rows get equal results; other columns are
    ignored (kept with ``keep``); an empty table gives no rows.
    """
    schema = docs.schema if keep else "doc_id long, n_words long, word_chars long, n_symbols long, n_dup_lines long, n_repeat_words long, base_failed boolean, kept boolean, covered double, longest_repeat long"

    def run(batches: Iterator[pa.RecordBatch]) -> Iterator[pa.RecordBatch]:
        for rows, data, offs in slices(batches):
            start, end, first = word_bounds(data, offs, SPACES)
            codes = word_hashes(data, start, end)
            n_words = np.diff(first)
            count = lambda x, at: np.diff(np.concatenate([[0], np.cumsum(x)])[at])
            chars = count(~SPACES[data] & ((data & 0xC0) != 0x80), offs)
            symbols = count(_SYMBOLS[data], offs)
            dup = _dup_lines(data, offs)
            text = np.repeat(np.arange(len(rows)), n_words)
            again = _repeated_words(codes, text)
            n_repeat = count(again, first)
            far = longest_repeats(codes, first)
            long_ = np.flatnonzero(far >= least)
            edge = np.zeros(len(codes) + 1, np.int64)
            np.add.at(edge, long_, 1)
            np.add.at(edge, long_ + far[long_], -1)
            covered = count(np.cumsum(edge)[:-1] > 0, first) / np.maximum(n_words, 1)
            longest = np.zeros(len(rows), np.int64)
            np.maximum.at(longest, text, far)
            failed = (n_words < 50) | (100 * n_repeat > 50 * n_words)
            kept = ~failed & (covered <= most_covered) & (longest <= most_repeat)
            if keep:
                yield rows.filter(pa.array(kept))
                continue
            longs = [pa.array(np.asarray(x, np.int64)) for x in (n_words, chars, symbols, dup, n_repeat)]
            yield pa.RecordBatch.from_arrays([rows.column(0).cast(pa.int64()), *longs, pa.array(failed), pa.array(kept), pa.array(covered), pa.array(longest)], ["doc_id", "n_words", "word_chars", "n_symbols", "n_dup_lines", "n_repeat_words", "base_failed", "kept", "covered", "longest_repeat"])

    return (docs if keep else docs.select("doc_id", "text")).mapInArrow(run, schema)


def _repeated_words(codes: np.ndarray, text: np.ndarray) -> np.ndarray:
    """Words inside 3-word windows that their text holds at least twice."""
    out = np.zeros(len(codes), bool)
    grams = windows(codes, 3)
    if not len(grams):
        return out
    ok = text[2:] == text[:-2]
    order = np.lexsort((grams, text[:-2]))
    order = order[ok[order]]
    g, t = grams[order], text[:-2][order]
    same = (g[1:] == g[:-1]) & (t[1:] == t[:-1])
    hit = np.concatenate([[False], same]) | np.concatenate([same, [False]]) if len(g) else np.zeros(0, bool)
    at = order[hit]
    for k in range(3):
        out[at + k] = True
    return out


def _dup_lines(data: np.ndarray, offs: np.ndarray) -> np.ndarray:
    """Lines with a word that equal an earlier line of their text."""
    cuts = np.zeros(256, bool)
    cuts[10] = True
    start, end, first = word_bounds(data, offs, cuts)  # empty lines have no word and never count
    h = word_hashes(data, start, end)
    solid = np.concatenate([[0], np.cumsum(~SPACES[data])])
    text = np.repeat(np.arange(len(offs) - 1), np.diff(first))
    some = np.flatnonzero(solid[end] > solid[start])
    order = some[np.lexsort((h[some], text[some]))]
    same = (h[order][1:] == h[order][:-1]) & (text[order][1:] == text[order][:-1]) if len(order) else np.zeros(0, bool)
    return np.bincount(text[order[1:][same]], minlength=len(offs) - 1) if len(order) else np.zeros(len(offs) - 1, np.int64)


def run_query(spark: SparkSession, docs: DataFrame) -> DataFrame:
    return repetition(docs)
