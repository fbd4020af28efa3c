"""Benchmark decontamination by multi-pattern search over words (Wu-Manber).

A pattern is a window of consecutive benchmark words. Patterns of one length m form a table: for each block of two
words the smallest distance from the block's end to a pattern's end, so that a block no pattern holds lets the scan
skip m-1 words. Where the distance is zero, a bucket keyed by the pattern's last words names the test strings, and a
direct comparison of all m words confirms an occurrence. Items shorter than the window get tables of their own length.

Defined cases: null or empty text has no words (zeros, empty lists, sha256 of the empty string in the query); null or
empty items have no windows; repeated item ids count once; repeated documents give one row each; an empty benchmark
hits nothing. Input columns other than the id and the text are ignored, so names cannot clash.
"""

from __future__ import annotations

from collections.abc import Iterator

import pyarrow as pa
from pyspark.sql import DataFrame
from pyspark.sql import functions as F

from . import common

Words = tuple[bytes, ...]


def words_of(raw: bytes) -> list[bytes]:
    """Lower-cased words of UTF-8 text: runs of ASCII digits and letters and of non-ASCII characters."""
    return raw.translate(common.WORD_BYTES).split()


class ShiftTable:
    """Search structure for patterns of one length."""

    def __init__(self, length: int, patterns: dict[Words, frozenset]):
        self.m = length
        self.block = min(2, length)
        self.key = min(4, length)
        self.skip = length - self.block + 1
        self.shift: dict = {}
        self.bucket: dict[Words, list[tuple[list[bytes], frozenset]]] = {}
        for words, items in patterns.items():
            for end in range(self.block, length + 1):
                block = words[end - self.block : end]
                self.shift[block] = min(self.shift.get(block, self.skip), length - end)
            self.bucket.setdefault(words[-self.key :], []).append((list(words), items))

    def occurrences(self, words: list[bytes]) -> Iterator[tuple[int, frozenset]]:
        """(start, items) of every occurrence."""
        m, shift, bucket, skip, n = self.m, self.shift.get, self.bucket.get, self.skip, len(words)
        key = self.key - 1
        at = m - 1
        if self.block == 2:
            while at < n:
                step = shift((words[at - 1], words[at]), skip)
                if step:
                    at += step
                    continue
                start = at - m + 1
                for pattern, items in bucket(tuple(words[at - key : at + 1]), ()):
                    if words[start : at + 1] == pattern:
                        yield start, items
                at += 1
        else:
            for at, word in enumerate(words):
                for _, items in bucket((word,), ()):
                    yield at, items


class PatternSet:
    """Shift tables for all pattern lengths of a set of benchmark items."""

    def __init__(self, items: list[tuple[object, bytes]], window: int):
        by_length: dict[int, dict[Words, set]] = {}
        for item, raw in items:
            words = words_of(raw)
            m = min(window, len(words))
            for at in range(len(words) - m + 1 if m else 0):
                by_length.setdefault(m, {}).setdefault(tuple(words[at : at + m]), set()).add(item)
        self.tables = [ShiftTable(m, {w: frozenset(x) for w, x in p.items()}) for m, p in sorted(by_length.items())]

    def find(self, words: list[bytes]) -> tuple[list[tuple[int, int]], set]:
        """Merged [start, end) word spans that lie inside occurrences, and the items that occur."""
        spans, items = [], set()
        for table in self.tables:
            for start, found in table.occurrences(words):
                spans.append((start, start + table.m))
                items |= found
        merged: list[list[int]] = []
        for start, end in sorted(spans):
            if merged and start <= merged[-1][1]:
                merged[-1][1] = max(merged[-1][1], end)
            else:
                merged.append([start, end])
        return [(a, b) for a, b in merged], items


_SPANS = pa.list_(pa.struct([("start", pa.int64()), ("stop", pa.int64())]))


def _scan(items, window, id_col, id_type, item_type):
    def scan(batches):
        patterns = PatternSet(items, window)
        out = pa.schema([(id_col, id_type), ("n_words", pa.int64()), ("spans", _SPANS), ("items", pa.list_(item_type))])
        for batch in common.slices(batches):
            counts, spans, found = [], [], []
            for raw in common.as_bytes(batch.column(1)):
                words = words_of(raw)
                hit, names = patterns.find(words)
                counts.append(len(words))
                spans.append([{"start": a, "stop": b} for a, b in hit])
                found.append(sorted(names))
            yield pa.record_batch([batch.column(0).cast(id_type), pa.array(counts, pa.int64()), pa.array(spans, _SPANS), pa.array(found, pa.list_(item_type))], schema=out)

    return scan


def find_contamination(
    docs: DataFrame,
    benchmark: DataFrame,
    window: int = 10,
    id_col: str = "doc_id",
    text_col: str = "text",
    item_col: str = "item_id",
    item_text: str = "text",
    max_pattern_bytes: int = 32 << 20,
) -> DataFrame:
    """One row per document: id, n_words, spans (merged word ranges inside occurrences), items (ids that occur).

    The benchmark goes to the scan tasks as a whole while its bytes stay under ``max_pattern_bytes``. A larger one is
    dealt into blocks by a hash of the item; each block is one pass over the documents whose hits are written to the
    shared folder, and the passes are merged per document, so no pattern is dropped at any size.
    """
    spark = docs.sparkSession
    docs = docs.select(F.col(id_col), F.col(text_col).cast("string").alias("__text"))
    items = benchmark.select(F.col(item_col).alias("item"), F.col(item_text).cast("string").alias("text")).where(
        "item is not null and text is not null"
    )
    _, total, small = common.fits_driver(items, F.octet_length("text"), max_pattern_bytes)
    id_type = dict(docs.dtypes)[id_col]
    item_type = dict(items.dtypes)["item"]
    arrow = {"bigint": pa.int64(), "int": pa.int32(), "string": pa.string()}
    schema = f"`{id_col}` {id_type}, n_words bigint, spans array<struct<start:bigint,stop:bigint>>, items array<{item_type}>"

    def one(part: DataFrame, source: DataFrame) -> DataFrame:
        rows = [(r[0], r[1].encode()) for r in part.collect()]
        return source.mapInArrow(_scan(rows, window, id_col, arrow[id_type], arrow[item_type]), schema)

    if small:
        return one(items, docs)
    blocks = -(-2 * total // max_pattern_bytes)
    base = common.materialize(docs.withColumn("__row", F.monotonically_increasing_id()), "decontam-docs")
    passes = []
    for b in range(blocks):
        part = items.where(F.pmod(F.xxhash64(F.col("item")), F.lit(blocks)) == b)
        rows = [(r[0], r[1].encode()) for r in part.collect()]
        hits = base.select("__row", "__text").mapInArrow(
            _scan(rows, window, "__row", pa.int64(), arrow[item_type]), schema.replace(f"`{id_col}` {id_type}", "`__row` bigint")
        )
        passes.append(common.materialize(hits, "decontam-pass"))
    every = passes[0]
    for more in passes[1:]:
        every = every.unionByName(more)
    merged = every.groupBy("__row").agg(
        F.max("n_words").alias("n_words"),
        F.array_sort(F.flatten(F.collect_list("spans"))).alias("raw"),
        F.array_sort(F.array_distinct(F.flatten(F.collect_list("items")))).alias("items"),
    )
    spans = F.expr(
        "aggregate(raw, cast(array() as array<struct<start:bigint,stop:bigint>>), (acc, s) -> "
        "if(size(acc) > 0 and element_at(acc, -1).stop >= s.start, "
        "concat(slice(acc, 1, size(acc) - 1), array(named_struct('start', element_at(acc, -1).start, 'stop', greatest(element_at(acc, -1).stop, s.stop)))), "
        "concat(acc, array(s))))"
    )
    return base.select(id_col, "__row").join(merged, "__row").select(id_col, "n_words", spans.alias("spans"), "items")


def contamination_digest(found: DataFrame, id_col: str = "doc_id") -> DataFrame:
    """The contract's columns from ``find_contamination``'s rows."""
    hit = F.expr("aggregate(spans, 0L, (a, s) -> a + s.stop - s.start)")
    names = F.array_join(F.array_sort(F.transform("items", lambda x: x.cast("string"))), ",")
    return found.select(
        id_col, "n_words", hit.alias("n_hit"), F.size("items").cast("long").alias("n_items"),
        F.sha2(names, 256).alias("items_sha256"), (hit > 0).alias("contaminated"),
    )


def drop_contaminated(
    docs: DataFrame, benchmark: DataFrame, window: int = 10, text_col: str = "text", item_col: str = "item_id", item_text: str = "text", max_pattern_bytes: int = 32 << 20
) -> DataFrame:
    """The documents in which no benchmark window occurs, with all their columns.

    Rows are judged one by one and never joined, so ids may be null or repeat. One narrow pass while the benchmark's bytes
    stay under ``max_pattern_bytes``; a larger one takes one pass for each block of items, over the rows that are left.
    """
    items = benchmark.select(F.col(item_col).alias("item"), F.col(item_text).cast("string").alias("text")).where("item is not null and text is not null")
    _, total, small = common.fits_driver(items, F.octet_length("text"), max_pattern_bytes)
    at = docs.columns.index(text_col)

    def keep(rows):
        def run(batches):
            patterns = PatternSet(rows, window)
            for batch in common.slices(batches):
                yield batch.filter(pa.array([not patterns.find(words_of(raw))[0] for raw in common.as_bytes(batch.column(at))], pa.bool_()))

        return run

    blocks = 1 if small else -(-2 * total // max_pattern_bytes)
    for b in range(blocks):
        part = items if small else items.where(F.pmod(F.xxhash64(F.col("item")), F.lit(blocks)) == b)
        left = docs.mapInArrow(keep([(r[0], r[1].encode()) for r in part.collect()]), docs.schema)  # about max_pattern_bytes
        if small:
            return left
        before, docs = docs, common.materialize(left, "decontam-left")
        if b:
            common.discard(before)
    return docs
