"""Exact substring deduplication with suffix arrays.

Every byte that lies in a string of ``min_len`` bytes which also starts earlier in the corpus
(smaller doc_id, or the same document further left) is marked for removal.

1. Documents are dealt into shards of some megabytes by a hash of their id and text.
2. Each window of ``min_len`` bytes gets the least hash of its 32-byte grams as its key.  Equal
   windows have equal keys, so a key seen once in the whole corpus needs no further work.  Runs of
   neighbouring windows share a key (35 on average), which makes the table of keys a fraction
   of the text.
3. Per shard, a suffix array over the text around repeated keys is built by Larsson-Sadakane
   refinement in numpy; Kasai's common prefixes, run in lanes, give the repeats inside the shard.
   What starts later than another occurrence in its shard is marked here and travels no further, so
   a passage that a third of all documents share leaves each shard once.
4. What is left of repeated keys goes to the task of its key; there the windows of all shards are
   put into one ordered table, and each shard's run is placed in it by binary search.  Order is that of
   a 64-bit fingerprint; every equality is confirmed on the bytes.  Keys with more than ``hot``
   occurrences travel as single windows under their own fingerprint, so no key fills one task.
5. Marks meet the text of their shard once more.

Cases: a null text is empty and gives the digest of no bytes; texts shorter than ``min_len`` are kept whole;
a null doc_id counts as smaller than all others; rows that share a doc_id count as separate documents in
a fixed order, by shard and then by text.  Memory of a task follows the shard size and the longest document, not the corpus.
"""

from __future__ import annotations

import hashlib
from collections.abc import Iterator

import numpy as np
import pyarrow as pa
import pyarrow.compute as pc
from pyspark.sql import DataFrame, SparkSession
from pyspark.sql import Window as W
from pyspark.sql import functions as F

from bandspark.llm.common import LOWEST, blob, doc_text, table, words_at

GRAM = 32
_BLOCK = 1 << 16
_ODD = np.uint64(0x9E3779B97F4A7C15)
_ODD2 = np.uint64(0xC2B2AE3D27D4EB4F)
PIECE = "key long, shard int, row int, doc_id long, first long, last long, part binary"


def suffix_array(text: np.ndarray, depth: int) -> tuple[np.ndarray, np.ndarray]:
    """Places of text in the order of their first depth bytes, and the rank of each place.

    Larsson-Sadakane: after a first sort by eight bytes, only groups that are still tied are
    sorted again, by the rank of the place where the already ordered prefix ends; a group's number
    is the place of its first member, so ranks of finished groups stay as they are.
    """
    n = len(text)
    order = np.argsort(head := words_at(text, 0))
    head = head[order]
    new = np.ones(n, bool)
    new[1:] = head[1:] != head[:-1]
    del head
    starts = np.flatnonzero(new)
    sizes = np.diff(np.append(starts, n))
    rank = np.empty(n, np.int64)
    rank[order] = np.repeat(starts, sizes)
    known = 8
    while known < depth:
        step = min(known, depth - known)
        tied = np.flatnonzero(np.repeat(sizes > 1, sizes))
        if not len(tied):
            break
        place = order[tied]
        after = place + step
        pair = rank[place] * np.int64(n + 1) + np.where(after < n, rank[np.minimum(after, n - 1)] + 1, 0)
        again = np.argsort(pair)
        pair = pair[again]
        order[tied] = place[again]
        fresh = np.ones(len(pair), bool)
        fresh[1:] = pair[1:] != pair[:-1]
        new[tied] = fresh
        starts = np.flatnonzero(new)
        sizes = np.diff(np.append(starts, n))
        number = np.repeat(starts, sizes)
        rank[order[tied]] = number[tied]
        known += step
    return order, rank


def common_prefixes(text: np.ndarray, order: np.ndarray, rank: np.ndarray, most: int, lane: int = 256) -> np.ndarray:
    """Bytes, at most ``most``, that each suffix in order shares with the one before it.

    Kasai's rule (going one place right loses at most one byte) runs along lanes of neighbouring places,
    all lanes at once; each step compares eight bytes.  The order is known to ``most`` bytes only: equal ranks
    share that much, and after such a pair the rule gives nothing for a pair of unequal ranks.
    """
    n = len(text)
    out = np.zeros(n, np.int16)
    if n < 2:
        return out
    before = np.full(n, -1, np.int64)
    before[order[1:]] = order[:-1]
    head = words_at(text, most + 16)
    tail = n - np.arange(n, dtype=np.int64)
    shared = np.zeros(n, np.int16)
    at0 = np.arange(0, n, lane)
    h = np.zeros(len(at0), np.int64)
    for k in range(lane):
        at = at0 + k
        if at[-1] >= n:
            at, h = at[:-1], h[:-1]
            at0 = at0[:-1]
            if not len(at):
                break
        other = before[at]
        tied = (other >= 0) & (rank[at] == rank[other])
        h = np.where(tied, most, np.where((h >= most) | (other < 0), 0, np.maximum(h - 1, 0)))
        go = np.flatnonzero((other >= 0) & (h < most))
        while len(go):
            differ = head[at[go] + h[go]] ^ head[other[go] + h[go]]
            same = np.where(differ == 0, 8, _leading_zero_bytes(differ))
            h[go] += same
            go = go[(same == 8) & (h[go] < most)]
        h = np.minimum(h, most)
        shared[at] = np.minimum(h, np.minimum(tail[at], np.where(other >= 0, n - other, 0)))
    out[:] = shared[order]
    out[0] = 0
    return out


def _leading_zero_bytes(x: np.ndarray) -> np.ndarray:
    n = np.zeros(len(x), np.int64)
    for bits in (32, 16, 8):
        empty = (x >> np.uint64(64 - bits)) == 0
        n += empty * (bits // 8)
        x = np.where(empty, x << np.uint64(bits), x)
    return n


def _mixed(head: np.ndarray, n: int) -> np.ndarray:
    h = head[:n] * _ODD
    for k in range(8, GRAM, 8):
        h ^= h >> np.uint64(29)
        h += head[k : n + k]
        h *= _ODD2
    h ^= h >> np.uint64(32)
    return h


def _least(h: np.ndarray, width: int, pick=np.minimum) -> np.ndarray:
    """Of each width neighbours; the last width - 1 places see fewer."""
    out, have = h, 1
    while have < width:
        step = min(have, width - have)
        joined = out.copy()
        joined[:-step] = pick(out[:-step], out[step:])
        out, have = joined, have + step
    return out


def keyed_runs(data: np.ndarray, starts: np.ndarray, min_len: int) -> dict[str, np.ndarray]:
    """Runs of neighbouring windows of one document that share a key: first and last window, key, weight.

    The weight is 2 where the key's gram occurs twice within the run, as a run can then repeat itself.
    """
    n, width = len(data), min_len - GRAM + 1
    sizes = np.diff(starts)
    ok = np.zeros(n + 1, np.int8)
    long = sizes >= min_len
    ok[starts[:-1][long]] += 1
    np.add.at(ok, starts[1:][long] - min_len + 1, np.int8(-1))
    ok = np.cumsum(ok[:n], dtype=np.int8) > 0
    head = np.zeros(n + 1, bool)
    head[starts[:-1]] = True
    parts = [_block_runs(data, ok, head, a, min(a + _BLOCK, n), width, min_len) for a in range(0, n, _BLOCK) if ok[a : a + _BLOCK].any()]
    if not parts:
        return {k: np.zeros(0, t) for k, t in (("first", np.int64), ("last", np.int64), ("key", np.uint64), ("weight", np.int64))}
    first, last, key, weight = (np.concatenate(x) for x in zip(*parts, strict=True))
    parts = (last - first) // width + 1  # no run is longer than a window's grams
    if (parts > 1).any():
        index = np.repeat(np.arange(len(first)), parts)
        nth = np.arange(len(index)) - np.repeat(np.cumsum(parts) - parts, parts)
        first, last, key, weight = first[index] + nth * width, np.minimum(last[index], first[index] + (nth + 1) * width - 1), key[index], weight[index]
    return {"first": first, "last": last, "key": key, "weight": weight}


def _block_runs(data, ok, head, a: int, b: int, width: int, min_len: int) -> tuple:
    """Runs among the windows that start in [a, b); a run that goes on in the next block is another run there."""
    low, high = max(0, a - width), min(len(data), b + 2 * width)
    here = words_at(data[low : min(len(data), high + GRAM)], GRAM + 8)
    h = _mixed(here, high - low)
    good = ok[low:high]
    least = _least(h, width)
    top = _least(np.where(good, least, 0)[::-1], width, np.maximum)[::-1]
    chosen = np.flatnonzero((top == h) & (top > 0))
    twice = np.zeros(high - low + 1, np.int64)
    close = np.flatnonzero((h[chosen[1:]] == h[chosen[:-1]]) & (np.diff(chosen) < min_len))
    twice[chosen[close] + 1] = 1
    twice = np.cumsum(twice)
    x, y = a - low, b - low
    good, least = good[x:y], least[x:y]
    begin = good.copy()
    begin[1:] &= ~good[:-1] | (least[1:] != least[:-1]) | head[a + 1 : b]
    end = good.copy()
    end[:-1] &= begin[1:] | ~good[1:]
    first, last = np.flatnonzero(begin), np.flatnonzero(end)
    weight = 1 + (twice[np.minimum(last + x + width, high - low)] > twice[first + x])
    return first + a, last + a, least[first], weight.astype(np.int64)


def _in_order(t: pa.Table) -> pa.Table:
    """By doc_id, nulls first, then text: the same numbering of a shard's rows in every stage and retry."""
    t = t.set_column(t.schema.get_field_index("doc_id"), "doc_id", t["doc_id"].fill_null(LOWEST))
    return t.take(pc.sort_indices(t, [("doc_id", "ascending"), ("text", "ascending")])) if len(t) else t


def _spans(hit: np.ndarray) -> tuple[np.ndarray, np.ndarray]:
    """First and last place of each run of True."""
    edge = np.diff(np.concatenate([[0], hit.view(np.int8), [0]]))
    return np.flatnonzero(edge == 1), np.flatnonzero(edge == -1) - 1


def _fingerprints(head: np.ndarray, at: np.ndarray, min_len: int) -> np.ndarray:
    h = np.zeros(len(at), np.uint64)
    for k in [*range(0, min_len - 8, 8), min_len - 8]:
        h ^= head[at + k]
        h *= _ODD
        h ^= h >> np.uint64(31)
    return h


def _shard_pieces(t: pa.Table, repeated: pa.Table, min_len: int, hot: int, block: int) -> pa.Table:
    """Marks of repeats inside the shard (null part), and pieces of repeated keys for other shards' tasks."""
    t = _in_order(t)
    shard = t["shard"][0].as_py()
    ids = t["doc_id"].to_numpy()
    data, starts = blob(t["text"])
    runs = keyed_runs(data, starts, min_len)
    keys = repeated["key"].to_numpy().view(np.uint64)
    by_key = np.argsort(keys)
    keys, totals, here = keys[by_key], repeated["total"].to_numpy()[by_key], repeated["n"].to_numpy()[by_key]
    if not len(keys) or not len(runs["first"]):
        return _pieces([], [], [], [], [], [], [])
    near = np.minimum(np.searchsorted(keys, runs["key"]), len(keys) - 1)
    known = keys[near] == runs["key"]
    first, last, key, near = runs["first"][known], runs["last"][known], runs["key"][known], near[known]
    wide = last - first + 1
    windows = np.repeat(first - (np.cumsum(wide) - wide), wide) + np.arange(wide.sum())
    again = np.zeros(len(data), bool)
    for k in range(0, len(windows), block):
        again[_repeats(data, windows[k : k + block], min_len)] = True
    one_block = len(windows) <= block
    out: list[list] = [[], [], [], [], [], [], []]
    a, b = _spans(again)
    if len(a):  # a run of windows can pass a document's end only by its bytes, never by its first places
        a, b = _cut(a, b, starts)
        row = np.searchsorted(starts, a, "right") - 1
        base = starts[row]
        _add(out, np.zeros(len(a), np.uint64), shard, row, ids, a - base, b - base + min_len, [None] * len(a))
    go = (totals[near] > here[near]) if one_block else np.ones(len(near), bool)
    free = np.zeros(len(data), bool)
    free[windows] = ~again[windows]
    alone = totals[near] > hot
    head = None
    for which in (go & ~alone, go & alone):
        if not which.any():
            continue
        w = wide[which]
        at = np.repeat(first[which] - (np.cumsum(w) - w), w) + np.arange(w.sum())
        run = np.repeat(np.flatnonzero(which), w)
        keep = free[at]
        at, run = at[keep], run[keep]
        if not len(at):
            continue
        if alone[run[0]]:
            head = words_at(data, min_len + 8) if head is None else head
            a = b = at
            k = _fingerprints(head, at, min_len)
        else:
            begin = np.ones(len(at), bool)
            begin[1:] = (at[1:] != at[:-1] + 1) | (run[1:] != run[:-1])
            i = np.flatnonzero(begin)
            a, b, k = at[i], at[np.append(i[1:], len(at)) - 1], key[run[i]]
        row = np.searchsorted(starts, a, "right") - 1
        base = starts[row]
        raw = data.tobytes()
        _add(out, k, shard, row, ids, a - base, b - base, [raw[x : y + min_len] for x, y in zip(a.tolist(), b.tolist(), strict=True)])
    return _pieces(*out)


def _cut(a: np.ndarray, b: np.ndarray, starts: np.ndarray) -> tuple[np.ndarray, np.ndarray]:
    """Spans of windows cut where a document ends."""
    row_a, row_b = np.searchsorted(starts, a, "right"), np.searchsorted(starts, b, "right")
    if (row_a == row_b).all():
        return a, b
    spans = [(max(x, starts[r - 1]), min(y, starts[r] - 1)) for x, y, p, q in zip(a, b, row_a, row_b, strict=True) for r in range(p, q + 1)]
    spans = [(x, y) for x, y in spans if x <= y]
    return np.array([x for x, _ in spans]), np.array([y for _, y in spans])


def _add(out, key, shard, row, ids, first, last, part) -> None:
    for to, x in zip(out, (key.view(np.int64), np.full(len(row), shard, np.int32), row.astype(np.int32), ids[row], first, last, part), strict=True):
        to.append(x)


def _pieces(*columns) -> pa.Table:
    types = (pa.int64(), pa.int32(), pa.int32(), pa.int64(), pa.int64(), pa.int64(), pa.binary())
    names = [x.split()[0] for x in PIECE.split(", ")]
    return pa.table([pa.chunked_array([pa.array(x, kind) for x in column], kind) for column, kind in zip(columns, types, strict=True)], names=names)


def _repeats(data: np.ndarray, windows: np.ndarray, min_len: int) -> np.ndarray:
    """Those of the windows, in rising order, that start later than an equal one."""
    if not len(windows):
        return windows
    cut = np.flatnonzero(np.diff(windows) != 1)
    edge = np.zeros(len(data) + 1, np.int32)
    np.add.at(edge, windows[np.concatenate([[0], cut + 1])], 1)
    np.add.at(edge, windows[np.append(cut, len(windows) - 1)] + min_len, -1)
    inside = np.cumsum(edge[:-1]) > 0
    used = np.flatnonzero(inside)
    text = data[used]
    at = (np.cumsum(inside) - 1)[windows]
    order, rank = suffix_array(text, min_len)
    group = np.cumsum(common_prefixes(text, order, rank, min_len) < min_len) - 1
    is_window = np.zeros(len(text), bool)
    is_window[at] = True
    keep = is_window[order]
    order, group = order[keep], group[keep]
    begin = np.ones(len(group), bool)
    begin[1:] = group[1:] != group[:-1]
    i = np.flatnonzero(begin)
    least = np.minimum.reduceat(order, i)
    late = order != np.repeat(least, np.diff(np.append(i, len(order))))
    return used[order[late]]


def _merge(t: pa.Table, min_len: int) -> pa.Table:
    """Marks (key 0, null part) of windows that another shard holds earlier; marks already made pass through."""
    is_piece = pc.is_valid(t["part"])
    marks, t = t.filter(pc.invert(is_piece)), t.filter(is_piece)
    if not len(t):
        return marks
    age = np.empty(len(t), np.int64)
    age[pc.sort_indices(t, [("doc_id", "ascending"), ("shard", "ascending"), ("row", "ascending"), ("first", "ascending")]).to_numpy()] = np.arange(len(t))
    by_shard = np.argsort(t["shard"].to_numpy(), kind="stable")
    t, age = t.take(pa.array(by_shard)), age[by_shard]
    data, starts = blob(t["part"])
    wide = np.diff(starts) - min_len + 1
    total = np.concatenate([[0], np.cumsum(wide)])
    at = np.repeat(starts[:-1] - total[:-1], wide) + np.arange(total[-1])
    head = words_at(data)
    print_ = np.concatenate([_fingerprints(head, at[k : k + _BLOCK], min_len) for k in range(0, len(at), _BLOCK)])
    age = (np.repeat(age, wide) << 32) + (at - np.repeat(starts[:-1], wide))
    order = np.argsort(print_)
    ordered = print_[order]
    begin = np.flatnonzero(np.concatenate([[True], ordered[1:] != ordered[:-1]]))
    merged, oldest = ordered[begin], np.minimum.reduceat(age[order], begin)  # the earliest window of each print
    del order, ordered
    late = np.empty(len(at), bool)
    rest = np.empty(len(at), np.int64)
    runs = total[np.concatenate([np.flatnonzero(np.diff(t["shard"].to_numpy(), prepend=-1)), [len(t)]])]
    for x, y in zip(runs[:-1], runs[1:], strict=True):  # a shard's run, in order, finds its places in the merged table by binary search
        run = x + np.argsort(print_[x:y])
        rest[run] = oldest[np.searchsorted(merged, print_[run])]
    late = rest != age
    # where the earliest window of each late one lies, to compare the strings themselves
    check = np.flatnonzero(late)
    where = np.empty(len(t), np.int64)
    where[age[total[:-1]] >> 32] = starts[:-1]
    wrong = np.zeros(len(check), bool)
    for k in range(0, len(check), _BLOCK):
        c = check[k : k + _BLOCK]
        mine, other = at[c], where[rest[c] >> 32] + (rest[c] & 0xFFFFFFFF)
        for j in [*range(0, min_len - 8, 8), min_len - 8]:
            wrong[k : k + _BLOCK] |= head[mine + j] != head[other + j]
    if wrong.any():  # different strings under one print: settle that print on whole strings
        raw, seen = data.tobytes(), set()
        odd = np.flatnonzero(np.isin(print_, print_[check[wrong]]))
        for x in odd[np.argsort(age[odd])]:
            text = raw[at[x] : at[x] + min_len]
            late[x] = text in seen
            seen.add(text)
    piece = np.repeat(np.arange(len(wide)), wide)
    begin = late.copy()
    begin[1:] &= ~late[:-1] | (piece[1:] != piece[:-1])
    end = late.copy()
    end[:-1] &= ~late[1:] | (piece[1:] != piece[:-1])
    a, b = np.flatnonzero(begin), np.flatnonzero(end)
    p = piece[a]
    first = t["first"].to_numpy()[p] + (at[a] - starts[p])
    out: list[list] = [[], [], [], [], [], [], []]
    _add(out, np.zeros(len(a), np.uint64), 0, t["row"].to_numpy()[p], np.zeros(1, np.int64)[np.zeros(int(t["row"].to_numpy().max()) + 1, np.int64)], first, first + (b - a) + min_len, [None] * len(a))
    out[1] = [t["shard"].to_numpy()[p]]
    return pa.concat_tables([marks.select(_pieces([], [], [], [], [], [], []).column_names), _pieces(*out)])


def _apply_marks(t: pa.Table, marks: pa.Table) -> pa.Table:
    t = _in_order(t)
    data, starts = blob(t["text"])
    gone = np.zeros(len(data) + 1, np.int32)
    row = marks["row"].to_numpy()
    np.add.at(gone, starts[row] + marks["first"].to_numpy(), 1)
    np.add.at(gone, starts[row] + marks["last"].to_numpy(), -1)
    gone = np.cumsum(gone[:-1]) > 0
    edge = gone.copy()
    edge[1:] &= ~gone[:-1]
    inner = starts[:-1][starts[:-1] < len(data)]
    edge[inner] |= gone[inner]
    total = np.concatenate([[0], np.cumsum(gone)])
    spans = np.concatenate([[0], np.cumsum(edge)])
    removed = total[starts[1:]] - total[starts[:-1]]
    raw = memoryview(np.ascontiguousarray(data))
    digests = []
    for k, (x, y) in enumerate(zip(starts[:-1].tolist(), starts[1:].tolist(), strict=True)):
        digests.append(hashlib.sha256(raw[x:y] if not removed[k] else data[x:y][~gone[x:y]].tobytes()).hexdigest())
    ids = t["doc_id"].to_numpy()
    return pa.table({
        "doc_id": pa.array(ids, pa.int64(), mask=ids == LOWEST), "n_bytes": np.diff(starts), "n_removed": removed,
        "n_spans": spans[starts[1:]] - spans[starts[:-1]], "kept_sha256": pa.array(digests, pa.string()),
        "removed": pa.array(_span_lists(gone, starts), pa.list_(pa.list_(pa.int64()))),
    })


def _span_lists(gone: np.ndarray, starts: np.ndarray) -> list:
    out: list = [[] for _ in range(len(starts) - 1)]
    a, b = _spans(gone)
    if len(a):
        a, b = _cut(a, b, starts)
        row = np.searchsorted(starts, a, "right") - 1
        for r, x, y in zip(row.tolist(), (a - starts[row]).tolist(), (b + 1 - starts[row]).tolist(), strict=True):
            out[r].append([x, y])
    return out


def suffix_dedup(docs: DataFrame, min_len: int = 100, shard_bytes: int = 4 << 20, hot: int = 2048) -> DataFrame:
    """(doc_id, n_bytes, n_removed, n_spans, kept_sha256, removed) per row; removed lists [start, end) in bytes."""
    if min_len < GRAM + 8:
        raise ValueError(f"min_len must be at least {GRAM + 8}")
    docs = doc_text(docs)
    size = docs.agg(F.sum(F.octet_length("text"))).first()[0] or 0
    n = max(1, -(-size // shard_bytes))
    base = docs.select(F.pmod(F.xxhash64("doc_id", "text"), F.lit(n)).cast("int").alias("shard"), "doc_id", F.col("text").cast("binary").alias("text")).repartition(n, "shard")

    def keys(t: pa.Table) -> pa.Table:
        t = _in_order(t)
        runs = keyed_runs(*blob(t["text"]), min_len)
        key, index = np.unique(runs["key"], return_inverse=True)
        weight = np.bincount(index, runs["weight"], len(key)).astype(np.int64)
        return pa.table({"key": key.view(np.int64), "shard": pa.array(np.full(len(key), t["shard"][0].as_py(), np.int32)), "n": weight})

    seen = base.groupBy("shard").applyInArrow(keys, "key long, shard int, n long")
    repeated = seen.withColumn("total", F.sum("n").over(W.partitionBy("key"))).where("total > 1")

    def local(t: pa.Table, known: pa.Table) -> pa.Table:
        return _shard_pieces(t, known, min_len, hot, shard_bytes) if len(t) else _pieces([], [], [], [], [], [], [])

    pieces = base.groupBy("shard").cogroup(repeated.groupBy("shard")).applyInArrow(local, PIECE)
    spread = F.when(F.col("part").isNull(), F.xxhash64("shard", "row", "first")).otherwise(F.col("key"))

    def merge(batches: Iterator[pa.RecordBatch]) -> Iterator[pa.RecordBatch]:
        got = list(batches)
        if got:
            yield from _merge(pa.Table.from_batches(got), min_len).to_batches()

    tasks = max(12, -(-size // (8 << 20)))
    marks = pieces.withColumn("to", spread).repartition(tasks, "to").drop("to").mapInArrow(merge, PIECE).select("shard", "row", "first", "last")

    def finish(t: pa.Table, m: pa.Table) -> pa.Table:
        return _apply_marks(t, m)

    out = "doc_id long, n_bytes long, n_removed long, n_spans long, kept_sha256 string, removed array<array<bigint>>"
    return base.groupBy("shard").cogroup(marks.groupBy("shard")).applyInArrow(finish, out)


def op1_suffix_dedup(spark: SparkSession, sf_dir: str) -> DataFrame:
    return suffix_dedup(table(spark, sf_dir, "documents")).drop("removed")


QUERIES = {"op1_suffix_dedup": op1_suffix_dedup}
ORACLE = {
    "op1_suffix_dedup": """
WITH docs AS (SELECT doc_id, hex(encode(coalesce(text, ''))) AS h FROM documents),
windows AS (SELECT doc_id, p, substr(h, 2 * p + 1, 200) AS s FROM (SELECT doc_id, h, unnest(range(0, length(h) // 2 - 99)) AS p FROM docs WHERE length(h) >= 200)),
late AS (SELECT doc_id, p FROM windows QUALIFY row_number() OVER (PARTITION BY s ORDER BY doc_id, p) > 1),
steps AS (SELECT doc_id, p, CASE WHEN p - lag(p) OVER (PARTITION BY doc_id ORDER BY p) <= 100 THEN 0 ELSE 1 END AS new FROM late),
runs AS (SELECT doc_id, p, sum(new) OVER (PARTITION BY doc_id ORDER BY p) AS g FROM steps),
spans AS (SELECT doc_id, min(p) AS a, max(p) + 100 AS b FROM runs GROUP BY doc_id, g),
gaps AS (SELECT doc_id, a, b, coalesce(lag(b) OVER (PARTITION BY doc_id ORDER BY a), 0) AS z FROM spans),
cut AS (SELECT doc_id, sum(b - a) AS n_removed, count(*) AS n_spans, max(b) AS last, string_agg(substr(h, 2 * z + 1, 2 * (a - z)), '' ORDER BY a) AS kept FROM gaps JOIN docs USING (doc_id) GROUP BY doc_id)
SELECT doc_id, length(h) // 2 AS n_bytes, CAST(coalesce(n_removed, 0) AS BIGINT) AS n_removed, coalesce(n_spans, 0) AS n_spans,
    sha256(unhex(CASE WHEN kept IS NULL THEN h ELSE kept || substr(h, 2 * last + 1) END)) AS kept_sha256
FROM docs LEFT JOIN cut USING (doc_id)"""
}
