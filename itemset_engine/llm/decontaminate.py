"""Benchmark decontamination by Wu-Manber multi-pattern search over words.

The alphabet is the word (64-bit hashes; occurrences are confirmed on the words' bytes). Patterns are
the windows of ``width`` consecutive words of the benchmark items; an item of fewer words is one
shorter pattern. Patterns of one length m form a searcher: a shift table over blocks of two words
says how far the window may move; a block with shift 0 leads, through its hash and that of the whole window,
to the patterns that end with it; comparison confirms an occurrence.

The index of a benchmark of up to ``TABLE_BYTES`` is built once, on the driver, as flat arrays and broadcast. A larger benchmark
is dealt into tables of that size, and the documents are searched once for each.
"""

from __future__ import annotations

import hashlib
from collections.abc import Iterator

import numpy as np
import pyarrow as pa
from pyspark.sql import DataFrame, SparkSession
from pyspark.sql import functions as F

from .common import dropped, slices, stored
from .textkernel import LOWER, NON_ALNUM, U, windows, word_bounds, word_hashes

#: Benchmark text that one broadcast index may cover (the index takes about eight times as much memory).
TABLE_BYTES = 16 << 20
#: Slots of a shift table: at least 16 for each pattern, within these bounds.
LEAST_BITS, MOST_BITS = 18, 27
#: Pairs of a document and an item that are held at once before equal ones are merged.
PAIRS = 1 << 20


class Words:
    """Lower-cased words of texts laid end to end; ``distinct`` once it is known that no two different words share a code."""

    __slots__ = ("data", "start", "end", "first", "codes", "distinct")

    def __init__(self, data: np.ndarray, offs: np.ndarray):
        self.data = LOWER[data]
        self.start, self.end, self.first = word_bounds(self.data, offs, NON_ALNUM)
        self.codes = word_hashes(self.data, self.start, self.end)
        self.distinct = False

    def check(self) -> None:
        """Compare words of equal codes byte by byte."""
        order = np.argsort(self.codes, kind="stable")
        twin = np.flatnonzero(self.codes[order[1:]] == self.codes[order[:-1]])
        self.distinct = bool(_same_words(self, order[twin + 1], self, order[twin], 1).all())


def _same_words(a: Words, i: np.ndarray, b: Words, j: np.ndarray, m: int) -> np.ndarray:
    """Whether the ``m`` words of ``a`` from each of ``i`` on are those of ``b`` from ``j`` on, byte by byte."""
    ok = np.ones(len(i), bool)
    for k in range(m):
        live = np.flatnonzero(ok)
        if not len(live):
            break
        p, q = a.start[i[live] + k].astype(np.int64), b.start[j[live] + k].astype(np.int64)
        n = a.end[i[live] + k] - p
        same = b.end[j[live] + k] - q == n
        for c in np.flatnonzero(same & (n > 64)):  # words that long are rare
            same[c] = bool((a.data[p[c] : p[c] + n[c]] == b.data[q[c] : q[c] + n[c]]).all())
        for at in range(int(n[same & (n <= 64)].max(initial=0))):
            c = np.flatnonzero(same & (n > at) & (n <= 64))
            same[c] = a.data[p[c] + at] == b.data[q[c] + at]
        ok[live[~same]] = False
    return ok


class WuManber:
    """Search for the windows of ``m`` words that begin at words ``at`` of ``words``; ``owner`` tells the item of each."""

    def __init__(self, m: int, words: Words, at: np.ndarray, owner: np.ndarray):
        self.m, self.block, self.words = m, min(2, m), words
        blocks = self._blocks(words.codes)
        self.bits = min(MOST_BITS, max(LEAST_BITS, (16 * len(at)).bit_length()))
        self.shift = np.full(1 << self.bits, min(m - self.block + 1, 255), np.uint8)
        for k in range(m - self.block + 1):  # the nearest to a window's end comes last and stays
            self.shift[self._slots(blocks[at + k])] = m - self.block - k
        whole = windows(words.codes, m)[at]
        key = self._key(blocks[at + m - self.block], whole)
        order = np.argsort(key, kind="stable")
        at, owner, whole, key = at[order].astype(np.int32), owner[order], whole[order], key[order]
        del blocks, order
        # equal windows are one pattern (one that another window of its bucket parts from a copy is found twice, which harms nothing)
        fresh = np.ones(len(at), bool)
        twin = np.flatnonzero(whole[1:] == whole[:-1])
        if words.distinct:
            for k in range(m):
                twin = twin[words.codes[at[twin] + k] == words.codes[at[twin + 1] + k]]
        else:
            twin = twin[_same_words(words, at[twin + 1], words, at[twin], m)]
        fresh[twin + 1] = False
        self.at, self.key = at[fresh], key[fresh]
        items = int(owner.max(initial=0)) + 1
        pairs = np.sort((np.cumsum(fresh) - 1) * items + owner)
        pairs = pairs[np.append(True, pairs[1:] != pairs[:-1])] if len(pairs) else pairs
        self.owner = (pairs % items).astype(np.int32)
        self.owners = np.searchsorted(pairs, np.arange(len(self.at) + 1) * items)

    def _blocks(self, codes: np.ndarray) -> np.ndarray:
        if self.block == 1:
            return codes
        return codes[:-1] * U(0x9E3779B97F4A7C15) + codes[1:]

    @staticmethod
    def _key(suffix: np.ndarray, whole: np.ndarray) -> np.ndarray:
        """Place in the buckets: by the suffix's hash, then by that of the window."""
        return (suffix & ~U(0xFFFFFFFF)) | (whole >> U(32))

    def _slots(self, blocks: np.ndarray) -> np.ndarray:
        return (blocks >> U(64 - self.bits)).astype(np.int64)

    def candidates(self, blocks: np.ndarray) -> np.ndarray:
        """Ends (as block positions) where the shift table does not rule out a window."""
        moves = self.shift[self._slots(blocks)].tobytes()
        found, at, end = [], self.m - self.block, len(moves)
        while at < end:
            step = moves[at]
            if step:
                at += step
            else:
                found.append(at)
                at += 1
        return np.array(found, np.int64)

    def search(self, text: Words) -> tuple[np.ndarray, np.ndarray]:
        """``(first word, pattern)`` of all occurrences that lie within one of the texts."""
        none = np.zeros(0, np.int64), np.zeros(0, np.int64)
        if len(text.codes) < self.m or not len(self.at):
            return none
        blocks = self._blocks(text.codes)
        last = self.candidates(blocks)
        first = last + self.block - self.m
        inside = np.searchsorted(text.first, first, side="right") == np.searchsorted(text.first, first + self.m - 1, side="right")
        first, last = first[inside], last[inside]
        if not len(first):
            return none
        key = self._key(blocks[last], windows(text.codes, self.m)[first])
        lo, hi = np.searchsorted(self.key, key), np.searchsorted(self.key, key, side="right")
        n = hi - lo
        pattern = np.repeat(lo - (np.cumsum(n) - n), n) + np.arange(int(n.sum()))
        first = np.repeat(first, n)
        same = _same_words(text, first, self.words, self.at[pattern], self.m)
        return first[same], pattern[same]


class Index:
    """Searchers of all lengths for ``(item, text)`` rows."""

    def __init__(self, rows: list[tuple[str, str]], width: int):
        rows = sorted(rows)
        self.items = sorted({item for item, _ in rows})
        number = {item: k for k, item in enumerate(self.items)}
        raw = [(text or "").encode("utf-8", "surrogatepass") for _, text in rows]
        words = Words(np.frombuffer(b"".join(raw), np.uint8), np.concatenate([[0], np.cumsum([len(x) for x in raw])]).astype(np.int64))
        words.start, words.end = words.start.astype(np.int32), words.end.astype(np.int32)  # a table has far less than 2**31 bytes
        words.check()
        n = np.diff(words.first)
        m = np.minimum(n, width)
        owner = np.array([number[item] for item, _ in rows], np.int64)
        self.searchers = []
        for length in np.unique(m[m > 0]).tolist():
            of = np.flatnonzero(m == length)
            count = n[of] - length + 1
            at = np.repeat(words.first[of] - (np.cumsum(count) - count), count) + np.arange(int(count.sum()))
            self.searchers.append(WuManber(length, words, at, np.repeat(owner[of], count)))

    def search(self, text: Words) -> tuple[np.ndarray, np.ndarray, np.ndarray]:
        """Which words are hit, and the distinct pairs ``(text, item)`` with an occurrence."""
        edge = np.zeros(len(text.codes) + 1, np.int64)
        wide = len(self.items)
        pairs = np.zeros(0, np.int64)
        for one in self.searchers:
            first, pattern = one.search(text)
            np.add.at(edge, first, 1)
            np.add.at(edge, first + one.m, -1)
            doc = np.searchsorted(text.first, first, side="right") - 1
            seen = np.unique(doc * len(one.at) + pattern) if len(first) else first
            doc, pattern = np.divmod(seen, max(1, len(one.at)))
            count = one.owners[pattern + 1] - one.owners[pattern]
            ends, lo = np.cumsum(count), 0
            while lo < len(count):
                hi = max(lo + 1, int(np.searchsorted(ends, (ends[lo - 1] if lo else 0) + PAIRS, side="right")))
                c = count[lo:hi]
                at = np.repeat(one.owners[pattern[lo:hi]] - (np.cumsum(c) - c), c) + np.arange(int(c.sum()))
                pairs = np.union1d(pairs, np.repeat(doc[lo:hi], c) * wide + one.owner[at])
                lo = hi
        doc, item = np.divmod(pairs, max(1, wide))
        return np.cumsum(edge[:-1]) > 0, doc, item


def _items(benchmark: DataFrame) -> DataFrame:
    return benchmark.where("item_id is not null and text is not null").select(F.col("item_id").cast("string").alias("item"), F.col("text").cast("string").alias("text")).distinct()


def _index(items: DataFrame, width: int) -> Index:
    return Index([(r.item, r.text) for r in items.collect()], width)


RESULT = "doc_id long, n_words long, n_hit long, n_items long, items_sha256 string, contaminated boolean"


def _results(ids: pa.Array, n_words: np.ndarray, n_hit: np.ndarray, names: list[list[str]]) -> pa.RecordBatch:
    digest = [hashlib.sha256(",".join(sorted(x)).encode()).hexdigest() for x in names]
    cols = [ids.cast(pa.int64()), pa.array(n_words, pa.int64()), pa.array(n_hit, pa.int64()), pa.array([len(x) for x in names], pa.int64()), pa.array(digest, pa.string()), pa.array(n_hit > 0, pa.bool_())]
    return pa.RecordBatch.from_arrays(cols, ["doc_id", "n_words", "n_hit", "n_items", "items_sha256", "contaminated"])


def _names(index: Index, doc: np.ndarray, item: np.ndarray, count: int) -> list[list[str]]:
    cuts = np.searchsorted(doc, np.arange(count + 1))
    return [[index.items[i] for i in item[a:b].tolist()] for a, b in zip(cuts[:-1], cuts[1:], strict=True)]


def contamination(docs: DataFrame, benchmark: DataFrame, width: int = 10, table_bytes: int = TABLE_BYTES, keep: bool = False) -> DataFrame:
    """Contract columns for each row of ``docs(doc_id, text)``; with ``keep`` the clean rows of ``docs`` instead.

    Null or wordless texts have no words and no hits. Items with a null or wordless text give no
    pattern, a null ``item_id`` is left out; repeated items count once. Items sharing a window all
    count. An empty benchmark leaves every document clean. Other columns are ignored (kept as they
    are with ``keep``). Rows without an id are searched like others.
    """
    items = _items(benchmark)
    total = items.agg(F.sum(F.octet_length("text")).alias("b")).first().b or 0
    if total > table_bytes:
        return _in_tables(docs, items, width, int(total // table_bytes) + 1, keep)
    shared = docs.sparkSession.sparkContext.broadcast(_index(items, width))

    def run(batches: Iterator[pa.RecordBatch]) -> Iterator[pa.RecordBatch]:
        index = shared.value
        for rows, data, offs in slices(batches):
            text = Words(data, offs)
            hit, doc, item = index.search(text)
            n_hit = np.diff(np.concatenate([[0], np.cumsum(hit)])[text.first])
            if keep:
                yield rows.filter(pa.array(n_hit == 0))
            else:
                yield _results(rows.column(0), np.diff(text.first), n_hit, _names(index, doc, item, len(rows)))

    return (docs if keep else docs.select("doc_id", "text")).mapInArrow(run, docs.schema if keep else RESULT)


def _in_tables(docs: DataFrame, items: DataFrame, width: int, parts: int, keep: bool) -> DataFrame:
    """``contamination`` for a benchmark above the broadcast limit: one search of the documents for each table.

    Only documents with an occurrence leave a row a table: their hit words as runs, and the items. Rows are known by id and
    text hash, so that equal rows share a result.
    """
    spark = docs.sparkSession
    key = F.xxhash64(F.coalesce(F.col("doc_id").cast("string"), F.lit("")), F.col("doc_id").isNull(), F.coalesce(F.col("text").cast("string"), F.lit("")))
    keyed = docs.select(key.alias("key"), "text")
    dealt = stored(items.withColumn("part", F.pmod(F.xxhash64("item"), F.lit(parts)).cast("int")), "benchmark")
    found = None
    for k in range(parts):
        shared = spark.sparkContext.broadcast(_index(dealt.where(F.col("part") == k).select("item", "text"), width))

        def run(batches: Iterator[pa.RecordBatch], shared=shared) -> Iterator[pa.RecordBatch]:
            index = shared.value
            for rows, data, offs in slices(batches):
                text = Words(data, offs)
                hit, doc, item = index.search(text)
                some = np.unique(doc)
                names = _names(index, doc, item, len(rows))
                runs = []
                for d in some.tolist():
                    own = np.concatenate([[False], hit[text.first[d] : text.first[d + 1]], [False]])
                    edge = np.flatnonzero(own[1:] != own[:-1])
                    runs.append([{"a": int(a), "b": int(b)} for a, b in zip(edge[::2], edge[1::2], strict=True)])
                yield pa.RecordBatch.from_arrays([rows.column(0).take(pa.array(some)), pa.array(runs, pa.list_(pa.struct([("a", pa.int64()), ("b", pa.int64())]))), pa.array([names[d] for d in some], pa.list_(pa.string()))], ["key", "runs", "items"])

        one = stored(keyed.mapInArrow(run, "key long, runs array<struct<a: long, b: long>>, items array<string>").dropDuplicates(["key"]), "hits")
        shared.unpersist()
        found = one if found is None else found.unionByName(one)
    dropped(dealt)
    if keep:
        return docs.withColumn("decontamination key", key).join(found.select(F.col("key").alias("decontamination key")).distinct(), "decontamination key", "left_anti").select(docs.columns)
    # runs of several tables overlap: their union is counted run by run in order of their starts
    merged = found.groupBy("key").agg(F.array_sort(F.flatten(F.collect_list("runs"))).alias("runs"), F.array_sort(F.array_distinct(F.flatten(F.collect_list("items")))).alias("items"))
    step = lambda acc, r: F.struct((acc["n"] + F.greatest(F.lit(0).cast("long"), r["b"] - F.greatest(r["a"], acc["reach"]))).alias("n"), F.greatest(acc["reach"], r["b"]).alias("reach"))
    n_hit = F.aggregate("runs", F.struct(F.lit(0).cast("long").alias("n"), F.lit(-1).cast("long").alias("reach")), step)["n"]
    hits = merged.select("key", n_hit.alias("n_hit"), F.size("items").cast("long").alias("n_items"), F.sha2(F.array_join("items", ","), 256).alias("items_sha256"))

    def count(batches: Iterator[pa.RecordBatch]) -> Iterator[pa.RecordBatch]:
        for rows, data, offs in slices(batches):
            _, _, first = word_bounds(LOWER[data], offs, NON_ALNUM)
            yield pa.RecordBatch.from_arrays([rows.column(0), rows.column(1), pa.array(np.diff(first), pa.int64())], ["key", "doc_id", "n_words"])

    sized = docs.select(key.alias("key"), F.col("doc_id").cast("long").alias("doc_id"), "text").mapInArrow(count, "key long, doc_id long, n_words long")
    zero = F.lit(0).cast("long")
    return sized.join(hits, "key", "left").select("doc_id", "n_words", F.coalesce("n_hit", zero).alias("n_hit"), F.coalesce("n_items", zero).alias("n_items"), F.coalesce("items_sha256", F.sha2(F.lit(""), 256)).alias("items_sha256"), F.col("n_hit").isNotNull().alias("contaminated"))


def decontaminated(docs: DataFrame, benchmark: DataFrame, **params) -> DataFrame:
    """The rows of ``docs`` in which no benchmark window occurs, with all their columns."""
    return contamination(docs, benchmark, keep=True, **params)


def run_query(spark: SparkSession, docs: DataFrame, benchmark: DataFrame) -> DataFrame:
    return contamination(docs, benchmark)
