"""Joins within a bucket, over Arrow batches of a tagged union of both relations.

Columns: _bkt int, _side int (0 inner, 1 outer), _x and _y (an inner row's key twice, or an outer row's interval), r and s structs.
"""

from __future__ import annotations

from collections.abc import Iterator

import numpy as np
import pyarrow as pa
import pyarrow.compute as pc


def _numbers(column) -> np.ndarray:
    return column.to_numpy(zero_copy_only=False)


def _expand(first: np.ndarray, count: np.ndarray, most: int) -> Iterator[tuple[np.ndarray, np.ndarray]]:
    """(row, match) index pairs in chunks of about most pairs; a single row's matches are cut as well."""
    total = np.concatenate([[0], np.cumsum(count)])
    k, done = 0, int(total[-1])
    while k < done:
        end = min(done, k + most)
        at = np.arange(k, end)
        row = np.searchsorted(total, at, "right") - 1
        yield row, first[row] + (at - total[row])
        k = end


def _joined(r: pa.Array, s: pa.Array, ri: np.ndarray, si: np.ndarray) -> pa.RecordBatch:
    return pa.RecordBatch.from_arrays([r.take(pa.array(ri)), s.take(pa.array(si))], ["r", "s"])


def _runs(bucket: np.ndarray, group: np.ndarray | None = None) -> Iterator[tuple[int, int]]:
    new = np.diff(bucket) != 0
    if group is not None:
        new |= group[1:] != group[:-1]
    cut = np.flatnonzero(new) + 1
    yield from zip([0, *cut.tolist()], [*cut.tolist(), len(bucket)], strict=True)


def probe_sorted(most: int = 200_000):
    """Inner rows of a bucket are held in key order; outer batches stream past and bisect into them.

    Rows come in the order of bucket, side, key; only the inner ones need the last.  With a column _g (equal columns as a number) a bucket
    is searched group by group, in the order of bucket, _g, side, key.  Held: one bucket of the inner relation and one batch.
    """

    def run(batches: Iterator[pa.RecordBatch]) -> Iterator[pa.RecordBatch]:
        now, keys, held, parts = None, None, None, []
        for b in batches:
            bucket, side, x, y = (_numbers(b[c]) for c in ("_bkt", "_side", "_x", "_y"))
            group = _numbers(b["_g"]) if "_g" in b.schema.names else None
            for lo, hi in _runs(bucket, group) if len(bucket) else ():
                name = bucket[lo] if group is None else (bucket[lo], group[lo])
                if now != name:
                    now, keys, held, parts = name, None, None, []
                inner = lo + int(np.searchsorted(side[lo:hi], 1))
                if inner > lo:
                    parts.append((x[lo:inner], b["r"].slice(lo, inner - lo)))
                if inner < hi and parts:
                    if held is None:
                        keys = np.concatenate([p for p, _ in parts])
                        held = pa.concat_arrays([p for _, p in parts])
                    first = np.searchsorted(keys, x[inner:hi], "left")
                    count = np.maximum(np.searchsorted(keys, y[inner:hi], "right") - first, 0)
                    outer = b["s"].slice(inner, hi - inner)
                    for row, match in _expand(first, count, most):
                        yield _joined(held, outer, match, row)

    return run


def _near(low: np.ndarray, high: np.ndarray, least: int, most: int) -> tuple[np.ndarray, np.ndarray]:
    """Interval ends as 32-bit distances from the least of the keys; ends beyond all keys come just beyond them."""
    return ((np.clip(low, least, most + 1) - least).astype(np.int32), (np.clip(high, least - 1, most) - least).astype(np.int32))


def _all_pairs(keys: np.ndarray, low: np.ndarray, high: np.ndarray, most: int, wide: int = 8192, tall: int = 32) -> Iterator[tuple[np.ndarray, np.ndarray]]:
    """(row, match) index pairs with low <= key <= high, in chunks of about most: each pair is compared, in tiles that a core's cache holds."""
    above, below = np.empty((tall, wide), bool), np.empty((tall, wide), bool)
    rows, matches, n = [], [], 0
    for j in range(0, len(low), tall):
        x, y = low[j : j + tall, None], high[j : j + tall, None]
        for i in range(0, len(keys), wide):
            part = keys[i : i + wide]
            a, b = above[: len(x), : len(part)], below[: len(x), : len(part)]
            np.greater_equal(part, x, out=a)
            np.less_equal(part, y, out=b)
            np.logical_and(a, b, out=a)
            if a.any():
                row, match = np.divmod(np.flatnonzero(a), len(part))
                rows.append(row + j)
                matches.append(match + i)
                n += len(row)
                if n >= most:
                    yield from _chunks(rows, matches, most)
                    rows, matches, n = [], [], 0
    yield from _chunks(rows, matches, most)


class _Sliced:
    """Whole keys of a block, from 0 on, by the digits of their cells: for each digit and each of its four values the keys that have it, a bit a key.

    A row is compared with all keys, 64 in a word, digit by digit of its cells, in any order of the keys; what stays is compared by the row's own
    ends.  A cell is some 16 to 32 times as wide as most intervals, which thus lie in one cell or two.
    """

    def __init__(self, keys: np.ndarray):
        self.keys, self.top, self.shift, self.digits = keys, int(keys.max()), None, []

    def _cut(self, shift: int) -> None:
        """Digits of the keys' cells of 2^shift; none where so many keys share a cell that it tells little."""
        self.shift, self.digits = shift, []
        cells = self.keys >> shift
        _, n = np.unique(cells, return_counts=True)
        if (n.astype(float) ** 2).sum() > len(cells) ** 2 / 200:
            return
        pad = -len(cells) % 64
        for at in range(0, max(3, ((self.top + 1) >> shift).bit_length()), 2):
            digit = cells >> at & 3
            self.digits.append([np.packbits(np.pad(digit == v, (0, pad)), bitorder="little").view(np.uint64) for v in range(4)])

    def pairs(self, low: np.ndarray, high: np.ndarray, most: int, tall: int = 16, least: int = 4096) -> Iterator[tuple[np.ndarray, np.ndarray]]:
        """As _all_pairs, which does it where there are few keys, many in a cell, or intervals over many cells."""
        widths = (high - low)[high >= low]  # not of intervals beyond all keys
        shift = (int(np.median(widths)) + 1).bit_length() + 4 if len(widths) else self.shift or 5
        if len(self.keys) >= least and shift != self.shift:
            self._cut(shift)
        first = low >> shift
        count = np.maximum(high >> shift, first) - first + 1
        if len(self.keys) < least or not self.digits or count.sum(dtype=np.int64) > 2 * len(low) + 1000:
            yield from _all_pairs(self.keys, low, high, most)
            return
        row = np.repeat(np.arange(len(low)), count)
        cell = first[row] + (np.arange(len(row)) - (np.cumsum(count) - count)[row])
        values = (cell[:, None] >> np.arange(0, 2 * len(self.digits), 2) & 3).tolist()
        words = len(self.digits[0][0])
        same = np.empty((tall, words), np.uint64)
        rows, matches, n = [], [], 0
        for j in range(0, len(row), tall):
            for mine, wanted in zip(same, values[j : j + tall], strict=False):
                np.bitwise_and(self.digits[0][wanted[0]], self.digits[1][wanted[1]], out=mine)
                for digit, v in zip(self.digits[2:], wanted[2:], strict=True):
                    np.bitwise_and(mine, digit[v], out=mine)
            found = same[: len(values[j : j + tall])].ravel()
            at = np.flatnonzero(found)
            which, bit = np.nonzero(np.unpackbits(found[at].view(np.uint8).reshape(-1, 8), axis=1, bitorder="little"))
            i, match = row[at[which] // words + j], at[which] % words * 64 + bit
            near = self.keys[match]
            ok = (low[i] <= near) & (near <= high[i])
            rows.append(i[ok])
            matches.append(match[ok])
            n += len(rows[-1])
            if n >= most:
                yield from _chunks(rows, matches, most)
                rows, matches, n = [], [], 0
        yield from _chunks(rows, matches, most)


def _chunks(rows: list[np.ndarray], matches: list[np.ndarray], most: int) -> Iterator[tuple[np.ndarray, np.ndarray]]:
    if rows:
        row, match = np.concatenate(rows), np.concatenate(matches)
        for k in range(0, len(row), most):
            yield row[k : k + most], match[k : k + most]


def compare_all(most: int = 200_000):
    """Nested loops: each outer row of a block is compared with each of its inner rows, whatever their order.

    Rows come in the order of bucket and side.  Whole keys are compared in 32 bits, from the least key of the block on, where its range
    allows that, and by the digits of their cells before: as exact, and several times as fast.  Held: one block of the inner relation and one batch.
    """

    def run(batches: Iterator[pa.RecordBatch]) -> Iterator[pa.RecordBatch]:
        now, keys, held, parts, ends = None, None, None, [], None
        for b in batches:
            bucket, side, x, y = (_numbers(b[c]) for c in ("_bkt", "_side", "_x", "_y"))
            for lo, hi in _runs(bucket) if len(bucket) else ():
                if now != bucket[lo]:
                    now, keys, held, parts = bucket[lo], None, None, []
                inner = lo + int(np.searchsorted(side[lo:hi], 1))
                if inner > lo:
                    parts.append((x[lo:inner], b["r"].slice(lo, inner - lo)))
                if inner < hi and parts:
                    if held is None:
                        keys, held = np.concatenate([p for p, _ in parts]), pa.concat_arrays([p for _, p in parts])
                        least, top, ends = keys.min(), keys.max(), None
                        if keys.dtype == np.int64 and int(top) - int(least) < (1 << 31) - 2 and least > np.iinfo(np.int64).min and top < np.iinfo(np.int64).max:
                            keys, ends = (keys - least).astype(np.int32), (least, top)
                            sliced = _Sliced(keys)
                    low, high = x[inner:hi], y[inner:hi]
                    if ends:
                        low, high = _near(low, high, *ends)
                    outer = b["s"].slice(inner, hi - inner)
                    for row, match in sliced.pairs(low, high, most) if ends else _all_pairs(keys, low, high, most):
                        yield _joined(held, outer, match, row)

    return run


def merge_window(most: int = 200_000):
    """Both sides in order; the outer rows that a coming inner row can still join stay in a window.

    An inner row (_side 1 here) comes at the upper end of its band, after all outer rows (_side 0) within it; rows below its lower
    end are dropped for good.  Held: one band and one batch, so no bucket has to fit.
    """

    def run(batches: Iterator[pa.RecordBatch]) -> Iterator[pa.RecordBatch]:
        now, keys, window = None, np.zeros(0), None
        for b in batches:
            bucket, side, x, y = (_numbers(b[c]) for c in ("_bkt", "_side", "_x", "_y"))
            for lo, hi in _runs(bucket) if len(bucket) else ():
                if now != bucket[lo]:
                    now, keys, window = bucket[lo], x[:0], None
                is_outer = np.flatnonzero(side[lo:hi] == 0) + lo
                is_inner = np.flatnonzero(side[lo:hi] == 1) + lo
                if len(is_outer):
                    new = b["s"].take(pa.array(is_outer))
                    window = new if window is None else pa.concat_arrays([window, new])
                    keys = np.concatenate([keys, y[is_outer]])
                if len(is_inner) and window is not None:
                    first = np.searchsorted(keys, x[is_inner], "left")
                    last = np.searchsorted(keys, y[is_inner], "right")
                    count = np.maximum(last - first, 0)
                    inner = b["r"].take(pa.array(is_inner))
                    for row, match in _expand(first, count, most):
                        yield _joined(inner, window, row, match)
                    drop = int(first[-1])
                    keys, window = keys[drop:], window.slice(drop)

    return run


def merge_backup(rescans, most: int = 200_000):
    """The textbook merge: a bucket's outer rows (_side 0) are held in order, and for each inner row (_side 1) the scan backs up to the first outer row
    of its band.  rescans counts the rows that are read again.
    """

    def run(batches: Iterator[pa.RecordBatch]) -> Iterator[pa.RecordBatch]:
        now, keys, held, parts, read, again = None, None, None, [], 0, 0
        for b in batches:
            bucket, side, x, y = (_numbers(b[c]) for c in ("_bkt", "_side", "_x", "_y"))
            for lo, hi in _runs(bucket) if len(bucket) else ():
                if now != bucket[lo]:
                    now, keys, held, parts, read = bucket[lo], None, None, [], 0
                inner = lo + int(np.searchsorted(side[lo:hi], 1))
                if inner > lo:
                    parts.append((y[lo:inner], b["s"].slice(lo, inner - lo)))
                if inner < hi and parts:
                    if held is None:
                        keys, held = np.concatenate([p for p, _ in parts]), pa.concat_arrays([p for _, p in parts])
                    first = np.searchsorted(keys, x[inner:hi], "left")
                    last = np.maximum(np.searchsorted(keys, y[inner:hi], "right"), first)
                    before = np.maximum.accumulate(np.concatenate([[read], last]))  # how far the scan had come
                    again += int(np.maximum(before[:-1] - first, 0).sum())
                    read = int(before[-1])
                    rows = b["r"].slice(inner, hi - inner)
                    for row, match in _expand(first, last - first, most):
                        yield _joined(rows, held, row, match)
        rescans.add(again)

    return run


def dual_sorted(most: int = 200_000):
    """Both sides of a bucket held in order; the interval ends of sorted outer rows move only forwards."""

    def run(r: pa.Table, s: pa.Table) -> pa.Table:
        none = pa.table({"r": pa.array([], r.schema.field("r").type), "s": pa.array([], s.schema.field("s").type)})
        if not len(r) or not len(s):
            return none
        r, s = r.sort_by("_x"), s.sort_by("_x")
        keys = _numbers(r["_x"])
        first = np.searchsorted(keys, _numbers(s["_x"]), "left")
        count = np.maximum(np.searchsorted(keys, _numbers(s["_y"]), "right") - first, 0)
        inner, outer = r["r"].combine_chunks(), s["s"].combine_chunks()
        inner, outer = (pa.concat_arrays(c.chunks) if isinstance(c, pa.ChunkedArray) else c for c in (inner, outer))
        parts = [_joined(inner, outer, match, row) for row, match in _expand(first, count, most)]
        return pa.Table.from_batches(parts, none.schema) if parts else none

    return run


def probe_resident(keys: np.ndarray, held: pa.Array, columns: list[str], most: int = 200_000):
    """The whole inner side, or its resident bucket, held on every task; outer rows (_x, _y, s) stream past."""

    def run(batches: Iterator[pa.RecordBatch]) -> Iterator[pa.RecordBatch]:
        for b in batches:
            x, y = _numbers(b["_x"]), _numbers(b["_y"])
            first = np.searchsorted(keys, x, "left")
            count = np.maximum(np.searchsorted(keys, y, "right") - first, 0)
            for row, match in _expand(first, count, most):
                yield _joined(held, b["s"], match, row)

    return run


def cogroup_probe(most: int = 200_000):
    """Both sides of a small bucket as tables: the inner one is sorted, outer rows bisect into it as they come."""

    def run(r: pa.Table, s: pa.Table) -> pa.Table:
        none = pa.table({"r": pa.array([], r.schema.field("r").type), "s": pa.array([], s.schema.field("s").type)})
        if not len(r) or not len(s):
            return none
        r = r.sort_by("_x")
        probe = probe_resident(_numbers(r["_x"]), _one(r["r"]), [], most)
        batch = pa.RecordBatch.from_arrays([_one(s[c]) for c in ("_x", "_y", "s")], ["_x", "_y", "s"])
        parts = list(probe([batch]))
        return pa.Table.from_batches(parts, none.schema) if parts else none

    return run


def _one(column: pa.ChunkedArray) -> pa.Array:
    got = column.combine_chunks()
    return got if not isinstance(got, pa.ChunkedArray) else pa.concat_arrays(got.chunks) if got.num_chunks else pa.array([], got.type)


def nearest_sorted(tie: str):
    """Of a bucket's inner rows, in the order of key and tie, for each outer row (its own key in _z) the nearest below or at it and above it.

    Rows between their own ends _x and _y only; of equal keys the first.  At most two rows per outer row, so no pairs are made.
    """

    def run(batches: Iterator[pa.RecordBatch]) -> Iterator[pa.RecordBatch]:
        now, keys, held, parts = None, None, None, []
        for b in batches:
            bucket, side, x, y, z = (_numbers(b[c]) for c in ("_bkt", "_side", "_x", "_y", "_z"))
            for lo, hi in _runs(bucket) if len(bucket) else ():
                if now != bucket[lo]:
                    now, keys, held, parts = bucket[lo], None, None, []
                inner = lo + int(np.searchsorted(side[lo:hi], 1))
                if inner > lo:
                    parts.append((x[lo:inner], b["r"].slice(lo, inner - lo)))
                if inner < hi and parts:
                    if held is None:
                        keys = np.concatenate([p for p, _ in parts])
                        held = pa.concat_arrays([p for _, p in parts])
                        order = pc.sort_indices(pa.table({"k": keys, "t": held.field(tie)}), sort_keys=[("k", "ascending"), ("t", "ascending")])
                        keys, held = keys[order.to_numpy()], held.take(order)
                    v, low, high = z[inner:hi], x[inner:hi], y[inner:hi]
                    below = np.searchsorted(keys, v, "right") - 1
                    below = np.where(below >= 0, np.searchsorted(keys, keys[np.maximum(below, 0)], "left"), -1)
                    above = np.searchsorted(keys, v, "right")
                    left = (below >= 0) & (keys[np.maximum(below, 0)] >= low)
                    right = (above < len(keys)) & (keys[np.minimum(above, len(keys) - 1)] <= high)
                    row = np.concatenate([np.flatnonzero(left), np.flatnonzero(right)])
                    yield _joined(held, b["s"].slice(inner, hi - inner), np.concatenate([below[left], above[right]]), row)

    return run


def count_sorted(c1, c2, exact: bool, weight: str | None = None):
    """How many inner rows each outer row (its key in _z) matches, without making the pairs.

    weight names a field of r that says how many rows an inner row stands for.  In doubles the interval was widened; ends move in until the predicate itself holds, which selects a run as rounding is monotone.
    """

    def run(batches: Iterator[pa.RecordBatch]) -> Iterator[pa.RecordBatch]:
        now, keys, parts = None, None, []
        for b in batches:
            bucket, side, x, y, z = (_numbers(b[c]) for c in ("_bkt", "_side", "_x", "_y", "_z"))
            for lo, hi in _runs(bucket) if len(bucket) else ():
                if now != bucket[lo]:
                    now, keys, parts = bucket[lo], None, []
                inner = lo + int(np.searchsorted(side[lo:hi], 1))
                if inner > lo:
                    parts.append((x[lo:inner], _numbers(b["r"].slice(lo, inner - lo).field(weight)) if weight else np.ones(inner - lo, np.int64)))
                if inner < hi and parts:
                    if keys is None:
                        keys = np.concatenate([k for k, _ in parts])
                        total = np.concatenate([[0], np.cumsum(np.concatenate([n for _, n in parts]))])
                    first = np.searchsorted(keys, x[inner:hi], "left")
                    last = np.searchsorted(keys, y[inner:hi], "right")
                    if not exact:
                        v, n = z[inner:hi], len(keys)
                        while (bad := (first < last) & ~(v <= keys[np.minimum(first, n - 1)] + c2)).any():
                            first = first + bad
                        while (bad := (first < last) & ~(keys[np.maximum(last - 1, 0)] - c1 <= v)).any():
                            last = last - bad
                    yield pa.RecordBatch.from_arrays([b["s"].slice(inner, hi - inner), pa.array(total[np.maximum(last, first)] - total[first])], ["s", "n"])

    return run
