"""Benchmark passages in documents, found by q-gram counting and banded alignment.

Texts are compared as UTF-8 bytes after Latin capitals are lowered and runs of white space become one space.  The segments of an item
are its stretches of ``segment`` bytes from every ``stride``-th byte on and the last one (all of it, if it is shorter); a document is
contaminated by an item when a region of it is within ``budget`` of a whole segment in edit distance (share of the segment's length).
So a verbatim quote of segment + stride - 1 bytes is always found, wherever in the item it starts.

1. A segment of m bytes and a region with at most e edits share at least m - q + 1 - q * e q-grams.  A bit table over
   all q-grams of the benchmark, of a fixed size, and a running count leave only documents with a window that has as many known q-grams as
   some segment needs; this reads each byte a constant number of times.
2. The q-grams of these few documents are counted per item in overlapping bands of diagonals; segments whose own stretch of a band
   reaches their bound stay.
3. Banded alignment of the whole segment verifies them, all candidates of a batch at once.

The first step reads the documents once.  The others go over what it left, once per block of the benchmark; a block's index has a fixed
largest size, and one is broadcast at a time.

Cases: null or empty texts match nothing, and items shorter than ``least`` bytes (by default those without a q-gram) are no evidence and
are not searched; null items are empty; rows are judged by their texts, whatever their ids; an empty benchmark or no documents give no rows.
"""

from __future__ import annotations

from collections.abc import Iterator

import numpy as np
import pyarrow as pa
from pyspark.sql import DataFrame, SparkSession
from pyspark.sql import functions as F

from bandspark.llm.common import blob, discard, doc_text, saved, small_batches, table, words_at

Q = 8
_SPACE = np.zeros(256, bool)
_SPACE[[9, 10, 11, 12, 13, 32]] = True
_LOW = np.arange(256, dtype=np.uint8)
_LOW[65:91] += 32
_LOW[_SPACE] = 32
_BITS = 22
_MULT = np.uint64(0x9E3779B97F4A7C15)


def normal(data: np.ndarray, starts: np.ndarray) -> tuple[np.ndarray, np.ndarray, np.ndarray]:
    """Lowered bytes with single spaces, where rows start in them, and the place of each in data."""
    low = _LOW[data]
    capital = np.flatnonzero((low[1:] >= 0x80) & (low[1:] <= 0x9E) & (low[1:] != 0x97) & (low[:-1] == 0xC3)) + 1
    low[capital] += 32  # capital Latin letters with marks
    space = low == 32
    first = np.zeros(len(data) + 1, bool)
    first[starts[:-1]] = True
    keep = ~space
    keep[1:] |= ~space[:-1]
    keep |= first[:-1]
    place = np.flatnonzero(keep)
    return low[place], np.searchsorted(place, starts), place


def _normal_text(text: str | None) -> bytes:
    raw = np.frombuffer((text or "").encode(), np.uint8)
    return normal(raw, np.array([0, len(raw)]))[0].tobytes().strip()


class Rule:
    """What a match is: lengths of segments, their distance, and the edits they may have."""

    def __init__(self, segment: int = 100, stride: int = 10, budget: float = 0.05, least: int = Q):
        self.segment, self.stride, self.budget, self.least = segment, stride, budget, max(least, Q)

    def of(self, length: np.ndarray) -> tuple[np.ndarray, np.ndarray, np.ndarray]:
        """Of items of these lengths: bytes of a segment, its edits, and the q-grams it must share."""
        size = np.minimum(length, self.segment)
        edits = (self.budget * size).astype(np.int64)
        return size, edits, size - Q + 1 - Q * edits


def _known(bits: np.ndarray, gram: np.ndarray, starts: np.ndarray) -> np.ndarray:
    known = bits[(gram * _MULT) >> np.uint64(64 - _BITS)]
    for k in range(1, Q):  # no q-gram crosses the end of a row
        known[np.maximum(starts[1:] - k, 0)] = False
    return known


def _windows(known: np.ndarray, window: int, least: int) -> np.ndarray:
    """Places of known q-grams from which a window has at least the least number of them."""
    total = np.concatenate([[0], np.cumsum(known, dtype=np.int32)])
    dense = total[np.minimum(np.arange(len(known)) + window, len(known))] - total[:-1] >= least
    return np.flatnonzero(dense & known)  # a region may start at its first shared q-gram


class Table:
    """The q-grams of a whole benchmark as bits, the least bound of its segments and their widest window."""

    def __init__(self, bits: np.ndarray, window: int, least: int):
        self.bits, self.window, self.least = bits, window, least

    def suspects(self, data: np.ndarray, starts: np.ndarray) -> np.ndarray:
        """Rows that may hold a segment."""
        if not self.window or len(data) < Q:
            return np.zeros(0, np.int64)
        at = _windows(_known(self.bits, words_at(data)[: len(data)], starts), self.window, self.least)
        return np.unique(np.searchsorted(starts, at, "right") - 1)


class Index:
    """The q-grams of a block of items by item and place."""

    def __init__(self, items: list[tuple[int, str]], rule: Rule):
        self.rule = rule
        kept = [(i, t) for i, t in ((i, _normal_text(t)) for i, t in items) if len(t) >= rule.least]
        self.item, self.text = [i for i, _ in kept], [t for _, t in kept]
        self.length = np.array([len(t) for t in self.text], np.int64)
        self.size, self.edits, self.bound = rule.of(self.length)
        if not kept:
            return
        self.flat = np.frombuffer(b"".join(self.text), np.uint8)
        self.begin = np.cumsum(self.length) - self.length
        n = self.length - Q + 1
        which = np.repeat(np.arange(len(n)), n)
        offset = np.arange(n.sum()) - np.repeat(np.cumsum(n) - n, n)
        gram = words_at(self.flat)[self.begin[which] + offset]
        order = np.argsort(gram, kind="stable")
        self.gram, self.first = np.unique(gram[order], return_index=True)
        self.count = np.diff(np.append(self.first, len(gram)))
        self.which, self.offset = which[order], offset[order]
        self.bits = np.zeros(1 << _BITS, bool)
        self.bits[(self.gram * _MULT) >> np.uint64(64 - _BITS)] = True
        self.window = int((self.size + self.edits).max())
        self.longest = int(self.size.max())

    def segments(self, item: int) -> np.ndarray:
        last = int(self.length[item] - self.size[item])
        return np.unique(np.append(np.arange(0, last, self.rule.stride), last))

    def search(self, data: np.ndarray, starts: np.ndarray) -> list[tuple[int, int, int, int, int, int]]:
        """(row, item's number, segment's start in it, start, end, edits): the best place of each segment in each row that holds it."""
        if not self.text or len(data) < Q:
            return []
        gram = words_at(data)[: len(data)]
        known = _known(self.bits, gram, starts)
        a = _windows(known, self.window, int(self.bound.min()))
        if not len(a):
            return []
        edge = np.zeros(len(data) + 1, np.int32)
        np.add.at(edge, a, 1)
        np.add.at(edge, np.minimum(a + self.window, len(data)), -1)
        hits = np.flatnonzero(known & (np.cumsum(edge[:-1]) > 0))
        near = np.minimum(np.searchsorted(self.gram, gram[hits]), len(self.gram) - 1)
        ok = self.gram[near] == gram[hits]
        hits, near = hits[ok], near[ok]
        if not len(hits):
            return []
        n = self.count[near]
        index = np.repeat(self.first[near] - (np.cumsum(n) - n), n) + np.arange(n.sum())
        place = np.repeat(hits, n)
        item, offset = self.which[index], self.offset[index]
        half = int(self.edits.max()) + 1  # bands of two halves overlap by one, so each region's diagonals lie in one of them
        row = np.searchsorted(starts, place, "right") - 1
        band = np.floor_divide(place - offset, half)
        key = np.stack([np.tile(row, 2), np.tile(item, 2), np.concatenate([band, band - 1]), np.tile(offset, 2)])
        key = key[:, np.lexsort(key[::-1])]
        fresh = np.ones(key.shape[1], bool)
        fresh[1:] = (key[:, 1:] != key[:, :-1]).any(0)
        key = key[:, fresh]
        new = np.ones(key.shape[1], bool)
        new[1:] = (key[:3, 1:] != key[:3, :-1]).any(0)
        first = np.flatnonzero(new)
        n = np.diff(np.append(first, key.shape[1]))
        found = []
        for f, m in zip(first.tolist(), n.tolist(), strict=True):
            row, item, band, _ = key[:, f].tolist()
            if m >= self.bound[item]:
                at, s = key[3, f : f + m], self.segments(item)
                held = np.searchsorted(at, s + self.size[item] - Q, "right") - np.searchsorted(at, s)
                found += [(row, item, band, x) for x in s[held >= self.bound[item]].tolist()]
        return self._align(data, starts, np.array(found, np.int64).T, 2 * half) if found else []

    def _align(self, data, starts, found, width: int) -> list[tuple[int, int, int, int, int, int]]:
        out: dict[tuple[int, int, int], tuple[int, int, int]] = {}
        half = width // 2
        slack = int(self.edits.max())
        span = width + 2 * slack  # diagonals that a path through the band can visit
        for k in range(0, found.shape[1], 4096):
            row, item, low, at = found[:, k : k + 4096]
            size = self.size[item]
            begin = low * half + at - slack  # the first diagonal
            j = np.arange(self.longest)
            text = np.where(j < size[:, None], self.flat[np.minimum((self.begin[item] + at)[:, None] + j, len(self.flat) - 1)], 0).astype(np.int16)
            cell = np.arange(span)
            from_, to = starts[row][:, None], starts[row + 1][:, None]
            inside0 = begin[:, None] + cell
            cost = np.where((inside0 >= from_) & (inside0 <= to), 0, 10_000)
            origin = inside0.copy()
            done = np.full(len(row), 10_000)
            best = np.zeros((len(row), 2), np.int64)
            for i in range(self.longest):
                here = begin[:, None] + i + cell  # data consumed before this step's byte, on each diagonal
                can = (here >= from_) & (here < to)
                byte = np.where(can, data[np.clip(here, 0, len(data) - 1)], 300)
                step = cost + (byte != text[:, i : i + 1])
                step[~can] = 10_000
                skip = np.concatenate([cost[:, 1:], np.full((len(row), 1), 10_000)], 1) + 1  # a segment's byte is missing
                use = skip < step
                moved = np.concatenate([origin[:, 1:], origin[:, -1:]], 1)
                cost, origin = np.where(use, skip, step), np.where(use, moved, origin)
                run = cost - cell  # a byte of the document is extra
                low_run = np.minimum.accumulate(run, 1)
                source = np.maximum.accumulate(np.where(run == low_run, cell, 0), 1)
                cost, origin = low_run + cell, np.take_along_axis(origin, source, 1)
                end = size == i + 1
                if end.any():
                    where = cost[end].argmin(1)
                    done[end] = cost[end, where]
                    best[end] = np.stack([origin[end, where], begin[end] + i + 1 + where], 1)
            for r, m, s, c, (x, y) in zip(row.tolist(), item.tolist(), at.tolist(), done.tolist(), best.tolist(), strict=True):
                if c <= self.edits[m] and ((r, m, s) not in out or c < out[r, m, s][2]):
                    out[r, m, s] = (x, y, c)
        return [(r, m, s, x, y, c) for (r, m, s), (x, y, c) in sorted(out.items())]


def _items(benchmark: DataFrame) -> DataFrame:
    return benchmark.select(F.col("item_id").cast("long").alias("item_id"), F.coalesce(F.col("text").cast("string"), F.lit("")).alias("text"))


def table_of(benchmark: DataFrame, rule: Rule) -> Table:
    """Bits of all items' q-grams: each task's are joined, and eight tables of half a megabyte reach the driver."""

    def merged(parts) -> pa.RecordBatch:
        bits, window, least = np.zeros(1 << (_BITS - 3), np.uint8), 0, 1 << 40
        for b, w, n in parts:
            bits |= b
            window, least = max(window, w), min(least, n)
        return pa.RecordBatch.from_pydict({"bits": [bits.tobytes()], "window": [window], "least": [least]})

    def one(text: bytes):
        bits = np.zeros(1 << _BITS, bool)
        size, edits, bound = rule.of(np.array([len(text)]))
        bits[(words_at(np.frombuffer(text, np.uint8))[: len(text) - Q + 1] * _MULT) >> np.uint64(64 - _BITS)] = True
        return np.packbits(bits), int(size[0] + edits[0]), int(bound[0])

    def partial(batches: Iterator[pa.RecordBatch]) -> Iterator[pa.RecordBatch]:
        texts = (t for b in batches for t in map(_normal_text, b["text"].to_pylist()) if len(t) >= rule.least)
        yield merged(map(one, texts))

    def again(batches: Iterator[pa.RecordBatch]) -> Iterator[pa.RecordBatch]:
        yield merged((np.frombuffer(x["bits"], np.uint8), x["window"], x["least"]) for b in batches for x in b.to_pylist())

    kind = "bits binary, window long, least long"
    got = _items(benchmark).select("text").mapInArrow(partial, kind).repartition(8).mapInArrow(again, kind).collect()
    all_ = merged((np.frombuffer(x["bits"], np.uint8), x["window"], x["least"]) for x in got).to_pylist()[0]
    return Table(np.unpackbits(np.frombuffer(all_["bits"], np.uint8)).astype(bool), all_["window"], all_["least"])


HITS = "doc_id long, item_id long, start long, end long, edits int, segment_start int, segment_bytes int"
_TEXT = "print1 long, print2 long"


def _found(docs: DataFrame, benchmark: DataFrame, block_bytes: int = 4 << 20, **options) -> DataFrame:
    """HITS and two prints of the text, per document and item."""
    spark, rule = docs.sparkSession, Rule(**options)
    shared = spark.sparkContext.broadcast(table_of(benchmark, rule))

    def first(batches: Iterator[pa.RecordBatch]) -> Iterator[pa.RecordBatch]:
        for b in small_batches(batches):
            data, starts, _ = normal(*blob(b["text"]))
            yield b.take(pa.array(shared.value.suspects(data, starts)))

    text = doc_text(docs)
    some = text.mapInArrow(first, text.schema).select("*", F.xxhash64("text").alias("print1"), F.xxhash64(F.lit(1), "text").alias("print2"))
    some = saved(some, "suspects")
    items = _items(benchmark)
    n = max(1, -(-(items.agg(F.sum(F.octet_length("text"))).first()[0] or 0) // block_bytes))
    block = F.pmod(F.xxhash64("item_id", "text"), F.lit(n))
    parts = []
    for k in range(n):
        part = spark.sparkContext.broadcast(Index([tuple(r) for r in items.where(block == k).orderBy("item_id", "text").collect()], rule))

        def find(batches: Iterator[pa.RecordBatch], part=part) -> Iterator[pa.RecordBatch]:
            index = part.value
            for b in small_batches(batches):
                raw, raw_starts = blob(b["text"])
                data, starts, place = normal(raw, raw_starts)
                best: dict = {}
                for r, m, s, x, y, c in index.search(data, starts):
                    if (r, m) not in best or (c, s) < best[r, m][0]:
                        best[r, m] = ((c, s), place[x] - raw_starts[r], place[y - 1] + 1 - raw_starts[r])
                if best:
                    rows = b.take(pa.array([r for r, _ in best], pa.int64()))
                    hit = [(index.item[m], int(x), int(y), c, s, int(index.size[m])) for (_, m), ((c, s), x, y) in best.items()]
                    kinds = (pa.int64(), pa.int64(), pa.int64(), pa.int32(), pa.int32(), pa.int32())
                    columns = [pa.array(c, t) for c, t in zip(zip(*hit, strict=True), kinds, strict=True)]
                    yield pa.RecordBatch.from_arrays([rows["doc_id"], *columns, rows["print1"], rows["print2"]], [x.split()[0] for x in f"{HITS}, {_TEXT}".split(", ")])

        parts.append(saved(some.mapInArrow(find, f"{HITS}, {_TEXT}"), "leaks"))
        part.unpersist()
    discard(some)
    return spark.read.schema(f"{HITS}, {_TEXT}").parquet(*(x.saved_at for x in parts))


def leaks(docs: DataFrame, benchmark: DataFrame, **options) -> DataFrame:
    """(doc_id, item_id, start, end, edits, segment_start, segment_bytes): bytes of the document that hold the item's best segment."""
    return _found(docs, benchmark, **options).drop("print1", "print2")


def decontaminated(docs: DataFrame, benchmark: DataFrame, **options) -> DataFrame:
    """The rows of docs, all columns, whose texts hold no item."""
    bad = _found(docs, benchmark, **options).selectExpr("print1 AS _print1", "print2 AS _print2").distinct()
    text = F.coalesce(docs["text"].cast("string"), F.lit(""))
    return docs.join(bad, (F.xxhash64(text) == bad["_print1"]) & (F.xxhash64(F.lit(1), text) == bad["_print2"]), "left_anti")


def op5_decontamination(spark: SparkSession, sf_dir: str) -> DataFrame:
    return leaks(table(spark, sf_dir, "documents"), table(spark, sf_dir, "benchmark"))


QUERIES = {"op5_decontamination": op5_decontamination}
ORACLE: dict[str, str] = {}
