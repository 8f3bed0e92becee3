"""Set similarity join on word shingles with a token-group matrix.

Two documents link when the Jaccard similarity of their shingle sets is at least ``part`` in ``whole``.

1. Each text becomes a set of 64-bit shingle hashes.  Equal sets form a class, which goes on as one row.
2. A class is known by its prefix: of its tokens in one global order the first n - ceil(part * n / whole) + 1, of which
   two classes that link share at least one.  The order is by hash, with tokens in more than ``hot`` prefixes moved to its end;
   their number is bounded by the choice of ``hot``, and any order gives the same links.
3. Classes that share their most frequent prefix token form a group.  The matrix holds, for each token of a group's union, the group and its range of
   sizes.  A class opens the groups whose union shares enough of its prefix for the needed overlap, and whose sizes can reach it.
4. A class stays in an opened group only if some pair can link there: how many tokens fall into equal ranges of hashes, about three
   a range, is known of each class, and the sum of the smaller counts is no less than what two sets share.
5. A group's task holds the sets of the classes that stay, and finds all their links by posting lists and products of matrices; a
   group of more than ``most`` rows or ``most_tokens`` shingles is dealt into blocks, and pairs of blocks are searched, each by a
   task of its own.  A task gives the number of links of each class, and those links that connect it.
6. Components of the links name each document's cluster.

A pair counts in the smallest group that both have opened; if it links, both stay there.  Every link is between whole sets, compared by two independent 64-bit hashes of
each shingle, so no false links come from the filters.

Cases: null, empty and wordless texts have no shingles and link with nothing; rows that share a doc_id are one node, and an id with several texts
counts as a link of each text that is similar; null ids get their size and neither component nor links; no documents give no rows.
"""

from __future__ import annotations

import hashlib
from collections.abc import Iterator

import numpy as np
import pyarrow as pa
from pyspark.sql import DataFrame, SparkSession
from pyspark.sql import functions as F

from bandspark.llm.common import blob, components, discard, doc_text, row_ranges, saved, small_batches, table, words_at

_SPACE = np.zeros(256, bool)
_SPACE[[9, 10, 11, 12, 13, 32]] = True
_LOW = np.arange(256, dtype=np.uint8)
_LOW[65:91] += 32
_M1, _M2 = np.uint64(0xFF51AFD7ED558CCD), np.uint64(0xC4CEB9FE1A85EC53)
_ALL = np.uint64(0xFFFFFFFFFFFFFFFF)
_LONG_WORD = 512


def _mix(x: np.ndarray) -> np.ndarray:
    x = x ^ (x >> np.uint64(33))
    x *= _M1
    x ^= x >> np.uint64(33)
    x *= _M2
    return x ^ (x >> np.uint64(33))


def word_hashes(data: np.ndarray, starts: np.ndarray, seed: int = 0) -> tuple[np.ndarray, np.ndarray]:
    """A hash of each lowered word, and how many words each row has."""
    parts = [_word_hashes(data[starts[a] : starts[b]], starts[a : b + 1] - starts[a], seed) for a, b in row_ranges(starts, 1 << 19)]
    return (np.concatenate([h for h, _ in parts]), np.concatenate([n for _, n in parts])) if parts else (np.zeros(0, np.uint64), np.zeros(0, np.int64))


def _word_hashes(data: np.ndarray, starts: np.ndarray, seed: int) -> tuple[np.ndarray, np.ndarray]:
    n = len(data)
    if not n:
        return np.zeros(0, np.uint64), np.zeros(len(starts) - 1, np.int64)
    space = _SPACE[data]
    edge = np.zeros(n + 1, bool)
    edge[starts] = True
    begin = ~space
    begin[1:] &= space[:-1] | edge[1:-1]
    end = ~space
    end[:-1] &= space[1:] | edge[1:-1]
    a, b = np.flatnonzero(begin), np.flatnonzero(end) + 1
    low = _LOW[data]
    head = words_at(low, 8)
    size = b - a
    h = _mix(size.astype(np.uint64) * _M2 + np.uint64(seed))
    live, k = np.flatnonzero(size <= _LONG_WORD), 0
    while len(live):  # all words' next eight bytes, those beyond a word's end as zeros
        left = size[live] - 8 * k
        x = head[a[live] + 8 * k]
        last = left < 8
        x[last] &= ~(_ALL >> (8 * left[last]).astype(np.uint64))
        h[live] = _mix(h[live] * _M1 + x)
        live, k = live[left > 8], k + 1
    for w in np.flatnonzero(size > _LONG_WORD).tolist():
        h[w] = int.from_bytes(hashlib.blake2b(low[a[w] : b[w]].tobytes(), digest_size=8, salt=bytes([seed])).digest(), "little")
    return h, np.diff(np.searchsorted(a, starts))


def _shingles(h: np.ndarray, n: np.ndarray, width: int) -> np.ndarray:
    """The hash of the width words from each word on, and after them for each row with fewer words that of all its words."""
    m = max(0, len(h) - width + 1)
    s = h[:m].copy()
    for k in range(1, width):
        s = _mix(s * _M1 + h[k : m + k])
    first = np.cumsum(n) - n
    few = np.full(len(n), 0, np.uint64)
    for k in range(width - 1):
        more = np.flatnonzero((n < width) & (n > k))
        few[more] = _mix((few[more] + np.uint64(k + 1)) * _M1 + h[first[more] + k])
    return np.concatenate([s, few])


def shingle_sets(column, width: int, twice: bool = False):
    """All rows' distinct shingle hashes, rising within a row, and where rows start; twice: and a second hash of each."""
    data, starts = blob(column)
    h, n = word_hashes(data, starts)
    s = _shingles(h, n, width)
    del h
    t = _shingles(word_hashes(data, starts, 1)[0], n, width) if twice else None
    ends = np.cumsum(n)
    first, beyond = ends - n, len(s) - len(n)
    few = s[beyond:].copy(), t[beyond:].copy() if twice else None
    bounds = np.zeros(len(n) + 1, np.int64)
    for r in range(len(n)):  # a row's set takes the place of its shingles, or of rows before them
        a = bounds[r]
        if n[r] >= width:
            x, y = first[r], ends[r] - width + 1
            got, at = np.unique(s[x:y], return_index=True) if twice else (np.unique(s[x:y]), None)
            second = t[x:y][at] if twice else None
        else:
            got, second = (few[0][r : r + (n[r] > 0)], few[1][r : r + (n[r] > 0)] if twice else None)
        bounds[r + 1] = a + len(got)
        s[a : bounds[r + 1]] = got
        if twice:
            t[a : bounds[r + 1]] = second
    return (s[: bounds[-1]], bounds, t[: bounds[-1]]) if twice else (s[: bounds[-1]], bounds)


def confirmed(tokens: np.ndarray, other: np.ndarray) -> np.ndarray:
    """The tokens, or if two shingles share a hash and differ in the second one, numbers that tell them apart."""
    order = np.argsort(tokens, kind="stable")
    t, o = tokens[order], other[order]
    if not ((t[1:] == t[:-1]) & (o[1:] != o[:-1])).any():
        return tokens
    return np.unique(np.stack([tokens, other], 1), axis=0, return_inverse=True)[1].ravel().astype(np.uint64)


def _key(tokens: np.ndarray) -> bytes:
    return hashlib.blake2b(tokens.tobytes(), digest_size=16).digest()


def _prefix(tokens: np.ndarray, hot: np.ndarray, part: int, whole: int) -> np.ndarray:
    n = len(tokens)
    m = n - -(-part * n // whole) + 1
    if not len(hot):
        return tokens[:m]
    is_hot = hot[np.minimum(np.searchsorted(hot, tokens), len(hot) - 1)] == tokens
    cool = tokens[~is_hot]
    return cool[:m] if len(cool) >= m else np.concatenate([cool, tokens[is_hot][: m - len(cool)]])


def _ranges(n: int) -> int:
    """The bits that number the ranges of hashes for a set of n tokens: a quarter to half as many ranges as tokens, 64 at least."""
    return min(20, max(6, (n - 1).bit_length() - 2))


def _marks(tokens: np.ndarray) -> bytes:
    """How many tokens fall into each range, a byte a range; nothing if a byte cannot hold a count."""
    if not len(tokens):
        return b""
    k = _ranges(len(tokens))
    count = np.bincount((tokens >> np.uint64(64 - k)).astype(np.int64), minlength=1 << k)
    return count.astype(np.uint8).tobytes() if count.max() < 256 else b""


def _near(n: np.ndarray, marks: list[bytes], part: int, whole: int, below: list[np.ndarray], side: np.ndarray | None = None) -> np.ndarray:
    """Which sets may link with another one here, going by their marks alone; no set that links is left out.

    Pairs that share a number in below belong to another group; with side, only pairs of two sides are looked at.
    """
    order = np.argsort(n, kind="stable")
    n, marks, below = n[order].astype(np.int64), [marks[k] for k in order], [below[k] for k in order]
    side = None if side is None else side[order]
    group = np.concatenate(below)
    row = np.repeat(np.arange(len(n)), [len(b) for b in below])[by := np.argsort(group, kind="stable")]
    names, first, many = np.unique(group[by], return_index=True, return_counts=True)
    shared = {int(g): row[x : x + m] for g, x, m in zip(names, first, many, strict=True) if m > 1}
    last = np.searchsorted(n * part, n * whole, "right")  # sets beyond are too large
    bits = np.array([_ranges(int(x)) for x in n])
    found = np.zeros(len(n), bool)
    for k in np.unique(bits).tolist():  # a pair is compared in the ranges of its smaller set
        start, end = np.searchsorted(bits, [k, k + 1])
        counts = np.full((last[end - 1] - start, 1 << k), 255, np.uint8)
        for r, m in enumerate(marks[start : last[end - 1]]):
            if m:
                c = np.frombuffer(m, np.uint8)
                counts[r] = c if len(c) == 1 << k else np.minimum(c.reshape(1 << k, -1).sum(1), 255)
        for a in range(start, end):
            free = ~found[a + 1 : last[a]] if found[a] else np.ones(last[a] - a - 1, bool)
            if side is not None:
                free &= side[a + 1 : last[a]] != side[a]
            for g in below[a].tolist():
                if not free.any():
                    break
                if g in shared:
                    x, y = np.searchsorted(shared[g], [a + 1, last[a]])
                    free[shared[g][x:y] - a - 1] = False
            b = np.flatnonzero(free) + a + 1
            if len(b):
                both = np.minimum(counts[b - start], counts[a - start]).sum(1, dtype=np.int64) if marks[a] else n[a]
                b = b[(whole + part) * both >= part * (n[a] + n[b])]
                found[b] = True
                found[a] |= len(b) > 0
    out = np.zeros(len(n), bool)
    out[order] = found
    return out


PREFIXES = "doc_id long, n int, key binary, prefix array<long>, marks binary"


def _prefixes(docs: DataFrame, width: int, part: int, whole: int, hot: np.ndarray) -> DataFrame:
    shared = docs.sparkSession.sparkContext.broadcast(hot)

    def make(batches: Iterator[pa.RecordBatch]) -> Iterator[pa.RecordBatch]:
        for b in small_batches(batches):
            tokens, starts = shingle_sets(b["text"], width)
            sets = [tokens[x:y] for x, y in zip(starts[:-1], starts[1:], strict=True)]
            first = [_prefix(t, shared.value, part, whole) if len(t) else t for t in sets]
            at = np.concatenate([[0], np.cumsum([len(x) for x in first])]).astype(np.int32)
            flat = pa.array(np.concatenate(first).view(np.int64) if first else np.zeros(0, np.int64))
            yield pa.RecordBatch.from_arrays([b["doc_id"], pa.array(np.diff(starts).astype(np.int32)), pa.array([_key(t) for t in sets], pa.binary()), pa.ListArray.from_arrays(pa.array(at), flat), pa.array([_marks(t) for t in sets], pa.binary())], ["doc_id", "n", "key", "prefix", "marks"])

    return docs.mapInArrow(make, PREFIXES)


def _first_tokens(docs: DataFrame, width: int, part: int, whole: int) -> DataFrame:
    """(token): of each text, twice as many of its least tokens as its prefix has."""

    def make(batches: Iterator[pa.RecordBatch]) -> Iterator[pa.RecordBatch]:
        for b in small_batches(batches):
            tokens, starts = shingle_sets(b["text"], width)
            n = np.diff(starts)
            m = np.minimum(n, 2 * (n - -(-part * n // whole) + 1))
            at = np.repeat(starts[:-1] - (np.cumsum(m) - m), m) + np.arange(m.sum())
            yield pa.RecordBatch.from_arrays([pa.array(tokens[at].view(np.int64))], ["token"])

    return docs.select("text").mapInArrow(make, "token long")


def _overlaps(sets: list[np.ndarray], rows: int) -> Iterator[tuple[int, np.ndarray]]:
    """(x, both): how many tokens set x, x + 1, ... of the first rows sets shares with every set, some rows at a time."""
    m = len(sets)
    token, number = np.unique(np.concatenate(sets), return_inverse=True)
    own = np.repeat(np.arange(m), [len(s) for s in sets])
    size = np.bincount(number, minlength=len(token))
    many = size > max(64, m // 16)  # tokens of many sets go through a matrix product, others through posting lists
    wide = many[number]
    dense = np.zeros((int(many.sum()), m), bool)
    dense[(np.cumsum(many) - 1)[number[wide]], own[wide]] = True
    keep = ~wide & (size[number] > 1)
    number, own = number[keep], own[keep]
    post = own[np.argsort(number, kind="stable")]
    count = np.bincount(number, minlength=len(token))
    at = np.cumsum(count) - count
    mine = np.searchsorted(own, np.arange(m + 1))
    work = np.concatenate([[0], np.cumsum(count[number])])[mine] + np.arange(m + 1) * m  # of the rows before each
    x = 0
    while x < rows:
        y = min(rows, max(x + 1, int(np.searchsorted(work, work[x] + (1 << 21), "right")) - 1))
        t, o = number[mine[x] : mine[y]], own[mine[x] : mine[y]] - x
        n = count[t]
        index = np.repeat(at[t] - (np.cumsum(n) - n), n) + np.arange(n.sum())
        both = np.bincount(np.repeat(o, n) * m + post[index], minlength=(y - x) * m).reshape(y - x, m)
        for k in range(0, len(dense), 256):
            part = dense[k : k + 256].astype(np.float32)
            both += (part[:, x:y].T @ part).astype(np.int64)
        yield x, both
        x = y


def _links(sets: list[np.ndarray], part: int, whole: int, weight: np.ndarray, below: list[np.ndarray], rows: int | None = None) -> tuple[list[tuple[int, int]], np.ndarray]:
    """Links that connect the sets as all links would, and for each set the weight of all sets that link with it.

    Pairs that share a number in below belong to another group and are left out.  With rows, only pairs of one
    of the first rows sets and one of the others are looked at.
    """
    m = len(sets)
    n = np.array([len(s) for s in sets])
    linked = np.zeros(m, np.int64)
    if m < 2:
        return [], linked
    label, out = np.arange(m), []
    group, number = np.unique(np.concatenate(below), return_inverse=True)
    many = np.array([len(b) for b in below])
    first = np.cumsum(many) - many
    known = np.sort(number * m + np.repeat(np.arange(m), many))
    for x, both in _overlaps(sets, m if rows is None else rows):
        a, b = np.nonzero((whole * both >= part * (n + n[x : x + len(both), None] - both)) & (both > 0))
        a += x
        a, b = (a[keep], b[keep]) if (keep := b > a if rows is None else b >= rows).any() else (a[:0], b[:0])
        apart = np.ones(len(a), bool)
        for k in range(0, len(a) if len(known) else 0, 1 << 14):
            p, q = a[k : k + (1 << 14)], b[k : k + (1 << 14)]
            c = many[p]
            code = number[np.repeat(first[p] - (np.cumsum(c) - c), c) + np.arange(c.sum())] * m + np.repeat(q, c)
            met = known[np.minimum(np.searchsorted(known, code), len(known) - 1)] == code
            apart[k + np.repeat(np.arange(len(p)), c)[met]] = False
        a, b = a[apart], b[apart]
        np.add.at(linked, a, weight[b])
        np.add.at(linked, b, weight[a])
        ends = np.flatnonzero(np.diff(a, append=-1)) + 1
        for start, end in zip(np.append(0, ends[:-1]).tolist(), ends.tolist(), strict=True) if len(a) else ():
            one, far = a[start], b[start:end]
            far = far[label[far] != label[one]]
            if len(far):
                new, at = np.unique(label[far], return_index=True)
                out += [(int(one), int(y)) for y in far[at]]
                label[np.isin(label, new)] = label[one]
    return out, linked


def similar(docs: DataFrame, width: int = 5, part: int = 80, whole: int = 100, hot: int = 64, most: int = 8192, most_tokens: int = 1 << 22, most_hot: int = 1_000_000) -> DataFrame:
    """(doc_id, n_shingles, component_id, links) per row of docs; links counts the other ids whose texts are similar enough."""
    spark, docs = docs.sparkSession, doc_text(docs)
    # tokens that would crowd a bucket, looked for in prefixes of twice the length, as those that move away let others in
    counted = saved(_first_tokens(docs, width, part, whole).groupBy("token").count().where(F.col("count") > hot), "hot")
    step = F.floor(F.log2("count") * 8)
    sums = np.array(counted.groupBy(step.alias("step")).count().orderBy(F.desc("step")).collect(), np.int64).reshape(-1, 2)
    steps = sums[np.cumsum(sums[:, 1]) <= most_hot, 0]  # the most frequent ones, if they are too many
    known = np.sort(counted.where(step >= int(steps[-1])).select("token").toArrow()["token"].to_numpy().view(np.uint64)) if len(steps) else np.zeros(0, np.uint64)
    prefixes = saved(_prefixes(docs, width, part, whole, known), "prefixes")
    rows = saved(prefixes.select("doc_id", "n", "key"), "rows")
    named_rows = rows.where("n > 0 AND doc_id IS NOT NULL")
    every = saved(prefixes.where("n > 0 AND doc_id IS NOT NULL").groupBy("key").agg(F.min("doc_id").alias("rep"), F.first("n").alias("n"), F.first("prefix").alias("prefix"), F.first("marks").alias("marks")), "every")
    classes = saved(every.select("key", "rep"), "classes")
    marks = saved(every.select(F.xxhash64("key").alias("key"), "n", "marks"), "marks")
    discard(counted, prefixes)
    tokens = every.select(F.xxhash64("key").alias("key"), "n", F.explode("prefix").alias("token"))
    # both sides of each join below are stored or freshly shuffled, so that a key with very many rows is split at run time
    per = saved(tokens.groupBy("token").agg(F.count("*").alias("d")).where("d > 1"), "per")
    shared = saved(tokens.join(per, "token"), "shared")
    discard(every, per)
    home = saved(shared.groupBy("key", "n").agg(F.max(F.struct("d", "token"))["token"].alias("g")), "home")
    # stored step by step, so that no two shuffles of the shared tokens are on disk at once
    inside = saved(shared.join(home, ["key", "n"]).select("key", "n", "token", "g"), "inside")
    discard(shared)
    matrix = saved(inside.groupBy("token", "g").agg(F.min("n").alias("low"), F.max("n").alias("high")), "matrix")
    # a class opens its own group, which needs no counting, and smaller ones.  If its prefix ends before the member's, what they share is
    # counted in c or in the class's rest, and must reach the overlap that the group's smallest fitting set asks for; else it is in c or in
    # the member's rest, which leaves c the least for the largest fitting set.
    need = F.ceil(F.lit(part) * (F.col("n") + F.greatest("low", F.ceil(F.col("n") * part / whole))) / (part + whole))
    rest = F.ceil(F.col("n") * F.lit(part) / whole) - 1  # tokens beyond the prefix
    largest = F.least("high", F.floor(F.col("n") * whole / part))
    enough = (F.col("c") + rest >= need) | (F.col("c") * (whole * (part + whole)) >= part * (whole * F.col("n") - part * largest))
    fits = (F.col("high") * whole >= F.col("n") * part) & (F.col("low") * part <= F.col("n") * whole)
    asked = inside.withColumnRenamed("g", "own").join(matrix, "token").where(fits & (F.col("g") < F.col("own")))
    foreign = asked.groupBy("key", "g", "n").agg(F.count("*").alias("c"), F.min("low").alias("low"), F.max("high").alias("high")).where(enough)
    opened = saved(foreign.select("key", "g", "n").unionByName(home), "opened")
    discard(home, inside, matrix)

    def seated(opened: DataFrame, most_tokens: int) -> tuple[DataFrame, DataFrame]:
        """(key, n, groups): each class's groups that others have opened too; and (g, blocks) of these groups."""
        blocks = F.greatest(F.ceil(F.col("m") / most), F.ceil(F.col("held") / most_tokens)).cast("int")
        sizes = saved(opened.groupBy("g").agg(F.count("*").alias("m"), F.sum("n").alias("held")).where("m > 1").select("g", blocks.alias("blocks")), "sizes")
        return saved(opened.join(sizes, "g").groupBy("key", "n").agg(F.collect_list("g").alias("groups")), "groups"), sizes

    def dealt(seats: DataFrame, sizes: DataFrame) -> DataFrame:
        """A row for each group and pair of blocks that a class is in; below: its smaller groups."""
        seats = seats.select("*", F.explode("groups").alias("g")).join(sizes, "g").withColumn("below", F.filter("groups", lambda x: x < F.col("g"))).drop("groups")
        return seats.withColumn("mine", F.pmod(F.xxhash64("key"), F.col("blocks")).cast("int"))

    def paired(seats: DataFrame) -> DataFrame:
        seats = seats.withColumn("other", F.explode(F.sequence(F.lit(0), F.col("blocks") - 1)))
        return seats.withColumn("x", F.least("mine", "other")).withColumn("y", F.greatest("mine", "other")).drop("other", "blocks")

    def sift(t: pa.Table) -> pa.Table:
        side = t["mine"].to_numpy() if t["x"][0].as_py() < t["y"][0].as_py() else None
        near = _near(t["n"].to_numpy(), t["marks"].to_pylist(), part, whole, [np.array(x, np.int64) for x in t["below"].to_pylist()], side)
        return t.select(["key", "g", "n"]).filter(pa.array(near))

    every, sizes = seated(opened, 8 * most_tokens)
    sifted = paired(dealt(every.join(marks, ["key", "n"]), sizes)).groupBy("g", "x", "y").applyInArrow(sift, "key long, g long, n int").distinct()
    near = saved(sifted, "near")
    discard(marks, opened, every, sizes)  # before texts move
    every, sizes = seated(near, most_tokens)
    copies = saved(named_rows.select("key", "doc_id").distinct().groupBy("key").agg(F.count("*").alias("copies")), "copies")
    named = classes.select("key", "rep", F.xxhash64("key").alias("short")).join(copies, "key").join(every.selectExpr("key AS short", "groups"), "short")
    seats = dealt(named.select("groups", "key", "rep", "copies"), sizes)
    texts = paired(docs.join(seats.withColumnRenamed("rep", "doc_id"), "doc_id"))

    def find(t: pa.Table) -> pa.Table:
        tokens, starts, other = shingle_sets(t["text"], width, twice=True)
        keys = t["key"].to_pylist()
        seen, pick = set(), []
        for k in range(len(keys)):  # other texts under the same id, and repeated rows, are not this class's
            s = tokens[starts[k] : starts[k + 1]]
            if keys[k] not in seen and _key(s) == keys[k]:
                seen.add(keys[k])
                pick.append(k)
        tokens = confirmed(tokens, other)
        x, y = t["x"][0].as_py(), t["y"][0].as_py()
        mine, rows = t["mine"].to_numpy(), None
        if x < y:  # a pair of blocks: pairs within one of them are another task's
            pick.sort(key=lambda k: mine[k] != x)
            rows = int((mine[pick] == x).sum())
        weight, below = t["copies"].to_numpy()[pick], t["below"].to_pylist()
        links, linked = _links([tokens[starts[k] : starts[k + 1]] for k in pick], part, whole, weight, [np.array(below[k], np.int64) for k in pick], rows)
        ids, some = t["doc_id"].to_numpy()[pick], np.flatnonzero(linked)
        none = lambda n, kind: pa.nulls(n, kind)
        a, b = np.array(links, np.int64).reshape(-1, 2).T
        return pa.table({
            "a": pa.chunked_array([pa.array(ids[a], pa.int64()), none(len(some), pa.int64())]), "b": pa.chunked_array([pa.array(ids[b], pa.int64()), none(len(some), pa.int64())]),
            "key": pa.chunked_array([none(len(a), pa.binary()), pa.array([keys[pick[k]] for k in some], pa.binary())]), "n": pa.chunked_array([none(len(a), pa.int64()), pa.array(linked[some], pa.int64())]),
        })

    found = saved(texts.groupBy("g", "x", "y").applyInArrow(find, "a long, b long, key binary, n long"), "links")
    links = found.where("key IS NULL").select("a", "b")
    # ids with several texts connect the classes of these
    several = saved(named_rows.groupBy("doc_id").agg(F.count("*").alias("k")).where("k > 1").select("doc_id"), "several")
    more = named_rows.join(several, "doc_id").join(classes.select("key", "rep"), "key").select(F.col("doc_id").alias("a"), F.col("rep").alias("b"))
    named = components(links.unionByName(more).distinct(), "links")
    far = found.where("key IS NOT NULL").groupBy("key").agg(F.sum("n").alias("far"))
    known = classes.select("key", "rep").join(copies, "key").join(far, "key", "left").selectExpr("key", "rep", "copies - 1 + coalesce(far, 0) AS links")
    known = known.join(named.withColumnRenamed("id", "rep"), "rep", "left").select("key", "links", F.coalesce("component_id", "rep").alias("component"))
    known = saved(known, "known")
    discard(classes, near, sizes, copies, every, found, several, named)
    out = rows.select("doc_id", "n", "key").join(known, "key", "left")
    there = F.col("doc_id").isNotNull()
    return out.select("doc_id", F.col("n").cast("long").alias("n_shingles"), F.when(there, F.coalesce("component", "doc_id")).alias("component_id"), F.coalesce(F.when(there, F.col("links")), F.lit(0)).alias("links"))


def first_of_each(docs: DataFrame, **options) -> DataFrame:
    """The rows of docs, all columns, whose id is the smallest of its component; rows that share that id all stay."""
    ids = similar(docs.select("doc_id", "text"), **options)
    lost = saved(ids.where("component_id < doc_id").select(F.col("doc_id").alias("_elsewhere")).distinct(), "lost")
    return docs.join(lost, docs["doc_id"].cast("long") == lost["_elsewhere"], "left_anti")


def op6_ngram_join(spark: SparkSession, sf_dir: str) -> DataFrame:
    return similar(table(spark, sf_dir, "documents"), width=3, part=90)


QUERIES = {"op6_ngram_join": op6_ngram_join}
ORACLE = {
    "op6_ngram_join": """
WITH RECURSIVE docs AS (
    SELECT doc_id, regexp_extract_all(translate(coalesce(text, ''), 'ABCDEFGHIJKLMNOPQRSTUVWXYZ', 'abcdefghijklmnopqrstuvwxyz'), '[^\\x20\\x09-\\x0D]+') AS w FROM documents
), sets AS (
    SELECT doc_id, list_distinct(CASE WHEN len(w) >= 3 THEN [w[k] || ' ' || w[k + 1] || ' ' || w[k + 2] for k in range(1, len(w) - 1)] WHEN len(w) > 0 THEN [array_to_string(w, ' ')] ELSE [] END) AS s FROM docs
), items AS (SELECT doc_id, len(s) AS n, unnest(s) AS x FROM sets),
both_ AS (SELECT a.doc_id AS a, b.doc_id AS b, a.n AS m, b.n AS n, count(*) AS c FROM items a JOIN items b ON a.x = b.x AND a.doc_id <> b.doc_id AND 100 * least(a.n, b.n) >= 90 * greatest(a.n, b.n) GROUP BY ALL),
links AS (SELECT a, b FROM both_ WHERE 100 * c >= 90 * (m + n - c)),
reach(a, b) AS (SELECT doc_id, doc_id FROM docs UNION SELECT r.a, l.b FROM reach r JOIN links l ON r.b = l.a)
SELECT s.doc_id, CAST(len(s) AS BIGINT) AS n_shingles, c.component_id, coalesce(l.links, 0) AS links
FROM sets s JOIN (SELECT a, min(b) AS component_id FROM reach GROUP BY a) c ON c.a = s.doc_id LEFT JOIN (SELECT a, count(*) AS links FROM links GROUP BY a) l ON l.a = s.doc_id"""
}
