"""Band joins: every method gives the same bag of rows, the inner relation's columns and then the outer one's."""

from __future__ import annotations

import math
import uuid
from dataclasses import replace
from functools import reduce
from operator import or_

import numpy as np
import pyarrow as pa
import pyarrow.compute as pc
from pyspark.sql import Column, DataFrame
from pyspark.sql import functions as F
from pyspark.sql import types as T

from bandspark import kernels, sampling
from bandspark.plans.choose import JoinPlan, plan_join
from bandspark.routing import Sides, Slices, range_vector, range_vector_and_rows, route_inner, route_outer, row_bytes, sides
from bandspark.sources.tables import shared_dir
from bandspark.spec import BandSpec

#: bytes of the inner side that may be held on every task
RESIDENT_BYTES = 256 << 20
#: pairs of rows that a task of nested loops compares at most, pairs below which more tasks save nothing, and bytes of the inner side that it holds
BLOCK_PAIRS, FEW_PAIRS, BLOCK_BYTES = 40_000_000_000, 1_000_000_000, 64 << 20
#: rows of the dealt side that Spark's nested loop compares with a held row at once
PACK = 16
#: rows of a group of equal columns that stay together in Spark's own join
GROUP_ROWS = 4000


def _samples(inner: DataFrame, n: int, seed: int, sample: str, **how) -> np.ndarray:
    a = F.col("_x")
    if sample == "exact":
        got = sampling.sample_exact(inner, a, n, seed)
    elif sample == "bernoulli":
        got = sampling.sample_bernoulli(inner, a, how.get("fraction", 0.01), seed)
    elif sample == "same_seed":
        key = f"r.{how['key']}"
        low, high = inner.agg(F.min(key), F.max(key)).first()
        rows = inner.select(F.col(key).alias("_key"), a)
        got = sampling.sample_parallel(rows, "_key", a, n, low or 0, high or 0, seed, how.get("use_catalog", True))
    else:
        raise ValueError(f"no such sample: {sample!r}")
    return got.toArrow()["_a"].to_numpy()


def splits_for(two: Sides, k: int, n: int, seed: int = 0, sample: str = "exact", **how) -> list:
    """k - 1 split values from n samples of the inner key; the driver sees only the samples."""
    return sampling.split_vector(_samples(two.inner, n, seed, sample, **how), k) if k > 1 else []


def default_k(spark) -> int:
    return max(2, int(spark.conf.get("spark.sql.shuffle.partitions", "200")))


def default_n(k: int) -> int:
    """Samples that keep every bucket within half of its mean: in proportion to k, times the logarithm of k."""
    return sampling.samples_relative(k, 0.5)


def _schema(two: Sides, *more: T.StructField) -> T.StructType:
    return T.StructType([T.StructField("r", two.inner.schema["r"].dataType), T.StructField("s", two.outer.schema["s"].dataType), *more])


def _tagged(two: Sides, inner: DataFrame, outer: DataFrame, k: int, *more: str, ordered: bool | None = True) -> DataFrame:
    """Both sides in one relation, a bucket to a partition, inner rows first and in order of their keys (outer ones too, if ordered; neither, if None)."""
    kinds = {"r": two.inner.schema["r"].dataType, "s": two.outer.schema["s"].dataType}
    none = F.lit(None)
    a = inner.select("_bkt", *more, F.lit(0).alias("_side"), "_x", F.col("_x").alias("_y"), F.col("_x").alias("_z"), "r", none.cast(kinds["s"]).alias("s"))
    b = outer.select("_bkt", *more, F.lit(1).alias("_side"), "_x", "_y", "_z", none.cast(kinds["r"]).alias("r"), "s")
    key = [] if ordered is None else [F.col("_x") if ordered else F.when(F.col("_side") == 0, F.col("_x"))]
    return a.unionByName(b).repartitionById(max(1, k), F.col("_bkt")).sortWithinPartitions("_bkt", *more, "_side", *key)


def _spread(two: Sides, inner: DataFrame, vector: list[tuple], splits: list, range_filter: bool, most_rows: int | None) -> tuple[DataFrame, DataFrame, int]:
    """Routed rows of both sides and the number of tasks, given the range vector of inner."""
    slices = Slices.of(vector, most_rows)
    if not slices.rows:
        return inner.limit(0).select("_x", "r", "_bkt"), two.outer.limit(0).withColumn("_bkt", F.lit(0)), 0
    ends = min(x[1] for x in slices.rows), max(x[2] for x in slices.rows)
    outer = route_outer(two.pruned(*ends) if range_filter else two.outer, splits)
    return slices.inner(inner), slices.outer(outer, range_filter), slices.total


def _vector(inner: DataFrame) -> list[tuple]:
    """The range vector, a row for each bucket."""
    return sorted(tuple(x) for x in range_vector(inner).collect())


def _routed(two: Sides, splits: list, range_filter: bool, most_rows: int | None) -> tuple[DataFrame, DataFrame, int]:
    inner = route_inner(two.inner, splits)
    return _spread(two, inner, _vector(inner), splits, range_filter, most_rows)


def grace_band_join(r: DataFrame, s: DataFrame, spec: BandSpec, k: int | None = None, n: int | None = None, seed: int = 0, sample: str = "exact", range_filter: bool = True, splits: list | None = None, most_rows: int | None = None, **how) -> DataFrame:
    """Sampled range buckets of R, overlapping replicas of S, both shuffled; sorted R buckets are probed by bisection."""
    two = sides(r, s, spec)
    k = k or default_k(r.sparkSession)
    splits = splits_for(two, k, n or default_n(k), seed, sample, **how) if splits is None else splits
    inner, outer, total = _routed(two, splits, range_filter, most_rows)
    return two.result(_tagged(two, inner, outer, total).mapInArrow(kernels.probe_sorted(), _schema(two)))


def _in_order(keys: pa.ChunkedArray, rows: pa.ChunkedArray) -> tuple:
    """Keys and rows of an inner part of checked size, by key."""
    t = pa.table({"x": keys, "r": rows}).sort_by("x")
    return t["x"].to_numpy(), kernels._one(t["r"])


def _held(inner: DataFrame) -> tuple:
    t = inner.select("_x", "r").toArrow()
    return _in_order(t["_x"], t["r"])


def _is_small(two: Sides, share: float, budget: int) -> bool:
    """Whether a share of R is, by the optimiser's estimate, so far below the budget that it can be fetched before its size is checked."""
    return two.r is not None and sampling.known_bytes(two.r) * share <= budget // 8


def _vector_and_held(two: Sides, inner: DataFrame, homes: range, share: float, budget: int) -> tuple[list[tuple], tuple | None]:
    """The range vector, and the buckets of homes in memory if the budget has room for them; one pass over R if they are small, else two."""
    fits = lambda vector: 0 < sum(x[4] for x in vector if x[0] in homes) <= budget
    if not _is_small(two, share, budget):
        vector = _vector(inner)
        return vector, _held(inner.where(F.col("_bkt").between(homes.start, homes.stop - 1))) if fits(vector) else None
    t = range_vector_and_rows(inner, homes).toArrow()
    vector = sorted(zip(*(t[c].to_pylist() for c in ("_bkt", "_low", "_high", "_n", "_bytes")), strict=True))
    if not fits(vector):
        return vector, None
    rows = kernels._one(t["_rows"]).flatten()
    return vector, _in_order(rows.field("_x"), rows.field("r"))


def _probe(two: Sides, outer: DataFrame, held) -> DataFrame:
    keys, rows = held
    shared = outer.sparkSession.sparkContext.broadcast((keys, rows))

    def run(batches):
        yield from kernels.probe_resident(*shared.value, [])(batches)

    return outer.select("_x", "_y", "s").mapInArrow(run, _schema(two))


def resident_band_join(r: DataFrame, s: DataFrame, spec: BandSpec, budget: int = RESIDENT_BYTES) -> DataFrame:
    """R held whole on every task, no samples and no shuffle; beyond the budget the shuffled method takes over."""
    two = sides(r, s, spec)
    vector, held = _vector_and_held(two, two.inner.withColumn("_bkt", F.lit(0)), range(1), 1.0, budget)
    if not vector:
        return two.result(r.sparkSession.createDataFrame([], _schema(two)))
    if held is None:
        return grace_band_join(r, s, spec)
    return two.result(_probe(two, two.pruned(vector[0][1], vector[0][2]), held))


def hybrid_band_join(r: DataFrame, s: DataFrame, spec: BandSpec, k: int | None = None, n: int | None = None, seed: int = 0, sample: str = "exact", resident: str = "first", budget: int = RESIDENT_BYTES, range_filter: bool = True, splits: list | None = None, most_rows: int | None = None, fraction: float | None = None, **how) -> DataFrame:
    """One bucket of R stays in memory everywhere and is probed where S is read; only the others are shuffled.

    k and n come from the cost model, given the share of R that memory holds (fraction, or what the budget holds of R's estimated bytes);
    with all of R in memory there is one bucket, no sample and no shuffle.  One pass over R gives every bucket's ends and bytes.  S is
    filtered by literals to the resident bucket's range on one way and to the others' on the other, so what a scan can skip is read once.

    resident: first, or hottest (the bucket that most outer rows meet).  A resident bucket beyond the budget is shuffled like the rest.
    """
    two = sides(r, s, spec)
    per = 1
    if k is None and splits is None:
        plan = plan_join(r, s, spec, budget, fraction, ("hybrid",))
        k, n = plan.k, n or plan.n
        if k > 1:  # the shuffled part in as many buckets as there are tasks to join them; the first ones together are the resident bucket
            per = -(-default_k(r.sparkSession) // k)
            n = max(n, default_n(k * per))
    k = k * per if k else default_k(r.sparkSession)
    splits = splits_for(two, k, n or default_n(k), seed, sample, **how) if splits is None else splits
    inner = route_inner(two.inner, splits)
    homes = range(min(per, len(splits) + 1))
    if resident == "hottest" and splits:
        met = route_outer(two.outer, splits).groupBy("_bkt").count().orderBy(F.desc("count"), "_bkt").first()
        homes = range(met[0], met[0] + 1) if met else homes
    vector, held = _vector_and_held(two, inner, homes, len(homes) / (len(splits) + 1), budget)
    rest = [x for x in vector if held is None or x[0] not in homes]
    out = []
    if held is not None:
        mine = [x for x in vector if x[0] in homes]
        out.append(_probe(two, two.pruned(min(x[1] for x in mine), max(x[2] for x in mine)), held))
    if rest or held is None:
        far = inner.where(~F.col("_bkt").between(homes.start, homes.stop - 1)) if held is not None else inner
        a, b, total = _spread(two, far, rest, splits, range_filter, most_rows)
        out.append(_tagged(two, a, b, total).mapInArrow(kernels.probe_sorted(), _schema(two)))
    return two.result(out[0] if len(out) == 1 else out[0].unionByName(out[1]))


def parallel_band_join(r: DataFrame, s: DataFrame, spec: BandSpec, p: int, n: int, key: str, seed: int = 0, use_catalog: bool = True, splits: list | None = None, most_rows: int | None = None) -> DataFrame:
    """The hybrid method on p sites, each of which keeps one bucket.

    Every fragment of R draws the same keys and keeps those that it stores; the coordinator sorts their values into p - 1 splits.  R is dealt
    out, and each site holds its bucket in memory in order; S is dealt out with its replicas, and its rows bisect into the bucket as they
    come, in no order.  No bucket is stored again, which is what the method saves over Grace.
    """
    two = sides(r, s, spec)
    splits = splits_for(two, p, n, seed, "same_seed", key=key, use_catalog=use_catalog) if splits is None else splits
    inner, outer, total = _routed(two, splits, True, most_rows)
    return two.result(_tagged(two, inner, outer, total, ordered=False).mapInArrow(kernels.probe_sorted(), _schema(two)))


def _merged(two: Sides, splits: list, fused: bool, rescans=None) -> DataFrame:
    d = two.domain
    inner, outer, total = _routed(two, splits, True, None)
    kinds = {"r": two.inner.schema["r"].dataType, "s": two.outer.schema["s"].dataType}
    c1, c2 = d.width(d.spec.c1), d.width(d.spec.c2)
    # an inner row's band, from its own key
    if d.kind == "double":
        slack = F.when(F.abs("_x") < 1e300, (F.abs("_x") + abs(c1) + abs(c2)) * F.lit(2.0**-49)).otherwise(0.0)
        low, high = F.col("_x") - F.lit(c1) - slack, F.col("_x") + F.lit(c2) + slack
    else:
        edge = F.lit((1 << 63) - 1)
        low = F.coalesce(F.try_subtract("_x", F.lit(c1).cast("bigint")), F.lit(-(1 << 63)) if c1 > 0 else edge)
        high = F.coalesce(F.try_add("_x", F.lit(c2).cast("bigint")), edge if c2 > 0 else F.lit(-(1 << 63)))
    a = inner.select("_bkt", F.lit(1).alias("_side"), low.alias("_x"), high.alias("_y"), "r", F.lit(None).cast(kinds["s"]).alias("s"))
    b = outer.select("_bkt", F.lit(0).alias("_side"), F.col("_z").alias("_x"), F.col("_z").alias("_y"), F.lit(None).cast(kinds["r"]).alias("r"), "s")
    if not fused:
        return two.result(_from_stored_runs(two, _store_runs(two, inner, outer, total)))
    rows = a.unionByName(b).repartitionById(max(1, total), F.col("_bkt"))
    if rescans is not None:  # outer rows first, to be read again and again
        return two.result(rows.sortWithinPartitions("_bkt", "_side", "_y").mapInArrow(kernels.merge_backup(rescans), _schema(two)))
    return two.result(rows.sortWithinPartitions("_bkt", "_y", "_side").mapInArrow(kernels.merge_window(), _schema(two)))


def _store_runs(two: Sides, inner: DataFrame, outer: DataFrame, k: int) -> str:
    """Both relations sorted in full and stored as tables, a bucket to a file; their common name."""
    spark, name = two.inner.sparkSession, f"band_runs_{uuid.uuid4().hex}"
    for side, rows in (("r", inner.select("_bkt", "_x", "r")), ("s", outer.select("_bkt", "_x", "_y", "s"))):
        rows.repartition(max(1, k), "_bkt").write.bucketBy(max(1, k), "_bkt").sortBy("_bkt", "_x").option("path", f"{shared_dir(spark)}/{name}_{side}").saveAsTable(f"{name}_{side}")
    return name


def _from_stored_runs(two: Sides, name: str) -> DataFrame:
    """The join of stored runs; it neither shuffles nor sorts them again."""
    spark, kernel = two.inner.sparkSession, kernels.dual_sorted()
    a, b = (spark.table(f"{name}_{side}").groupBy("_bkt") for side in "rs")
    return a.cogroup(b).applyInArrow(lambda x, y: kernel(x, y), _schema(two))


def presorted_band_join(r: DataFrame, s: DataFrame, spec: BandSpec, k: int | None = None, runs: str | None = None) -> tuple[DataFrame, str]:
    """(result, name of the runs): relations that a band of the same keys and widths has sorted and stored before are joined as they lie."""
    two = sides(r, s, spec)
    if runs is None:
        k = k or default_k(r.sparkSession)
        inner, outer, total = _routed(two, splits_for(two, k, default_n(k)), True, None)
        runs = _store_runs(two, inner, outer, total)
    return two.result(_from_stored_runs(two, runs)), runs


def sortmerge_band_join(r: DataFrame, s: DataFrame, spec: BandSpec, k: int | None = None, n: int | None = None, seed: int = 0, fused: bool = True, splits: list | None = None) -> DataFrame:
    """Both sides in key order, S passing through a window that spans one band.

    Fused: the last merge of the sort feeds the join.  Otherwise sorted relations are stored first, as bucketed tables that the join reads.
    """
    two = sides(r, s, spec)
    k = k or default_k(r.sparkSession)
    splits = splits_for(two, k, n or default_n(k), seed) if splits is None else splits
    return _merged(two, splits, fused)


def sortmerge_backup(r: DataFrame, s: DataFrame, spec: BandSpec, k: int | None = None, splits: list | None = None):
    """The textbook form, which backs up the inner scan for each outer row: (result, counter of rows read again)."""
    two = sides(r, s, spec)
    k = k or default_k(r.sparkSession)
    splits = splits_for(two, k, default_n(k)) if splits is None else splits
    rescans = r.sparkSession.sparkContext.accumulator(0)
    return _merged(two, splits, True, rescans), rescans


def dualsorted_band_join(r: DataFrame, s: DataFrame, spec: BandSpec, k: int | None = None, splits: list | None = None, seed: int = 0, sort_outer: bool = True) -> DataFrame:
    """Both sides of each bucket sorted and resident; without sort_outer only the inner one is sorted, and outer rows bisect into it."""
    two = sides(r, s, spec)
    k = k or default_k(r.sparkSession)
    splits = splits_for(two, k, default_n(k), seed) if splits is None else splits
    inner, outer, _ = _routed(two, splits, True, None)
    kernel = kernels.dual_sorted() if sort_outer else kernels.cogroup_probe()

    def run(a, b):
        return kernel(a, b)

    return two.result(inner.select("_bkt", "_x", "r").groupBy("_bkt").cogroup(outer.select("_bkt", "_x", "_y", "s").groupBy("_bkt")).applyInArrow(run, _schema(two)))


def _plain(r: DataFrame, s: DataFrame, spec: BandSpec):
    both = set(r.columns) & set(s.columns)
    a = r.select(*(F.col(c).alias(f"r_{c}" if c in both else c) for c in r.columns))
    b = s.select(*(F.col(c).alias(f"s_{c}" if c in both else c) for c in s.columns))
    return a, b, _on(r, s, spec, a.__getitem__, b.__getitem__)


def _on(r: DataFrame, s: DataFrame, spec: BandSpec, mine, other) -> Column:
    """The whole predicate; mine and other give the columns that _plain has named."""
    both, d = set(r.columns) & set(s.columns), spec.resolve(r, s)
    left, right = mine(f"r_{spec.left}" if spec.left in both else spec.left), other(f"s_{spec.right}" if spec.right in both else spec.right)
    on = d.usable(left) & d.usable(right) & d.predicate(left, right)
    for x, y in spec.equi_pairs:
        on &= mine(f"r_{x}" if x in both else x) == other(f"s_{y}" if y in both else y)
    if spec.residual:
        on &= F.expr(spec.residual)
    return on


def native_band_join(r: DataFrame, s: DataFrame, spec: BandSpec, how: str = "inner") -> DataFrame:
    """Spark's own join on the predicate, which compares all pairs: nested loops, or an equality join if the spec has equal columns.

    Pairs that Spark would leave to as many tasks as there are files or groups are dealt over more.
    """
    a, b, on = _plain(r, s, spec)
    if how != "inner":
        return a.join(b, on, how)
    return _native_groups(r, s, a, b, on, spec) if spec.equi else _native_loops(r, s, a, b, on, spec)


def _native_loops(r: DataFrame, s: DataFrame, a: DataFrame, b: DataFrame, on: Column, spec: BandSpec) -> DataFrame:
    """Spark's nested loops: a side that is known to be small is held on every task, and the other one is dealt over all tasks.

    Rows of the other side come in packs, so that Spark's loop reads a held row once for PACK pairs; each of them is compared with the ends of
    the held row's band.  The rows of a pack in which one lies between them are compared once more, by the predicate itself.
    """
    sizes = [sampling.known_bytes(x) for x in (a, b)]
    names = [c.lower() for c in (*a.columns, *b.columns, "_low", "_high", "_rows", "_one", "_key", "_row", "_pack")]
    if min(sizes) > RESIDENT_BYTES // 8 or len(set(names)) < len(names):  # names that only their frames tell apart
        return a.join(b, on)
    both, plain = set(r.columns) & set(s.columns), replace(spec, residual=None)
    left, right = (f"r_{spec.left}" if spec.left in both else spec.left), (f"s_{spec.right}" if spec.right in both else spec.right)
    if sizes[0] <= sizes[1]:
        held, dealt, mine, other, d = a, b, F.col(left), F.col(right), plain.swap().resolve(s, r)
    else:
        held, dealt, mine, other, d = b, a, F.col(right), F.col(left), plain.resolve(r, s)
    low, high = d.interval(d.key(mine))
    held = held.where(d.usable(mine)).select(*held.columns, low.alias("_low"), high.alias("_high")).where("_low <= _high")
    rows = dealt.where(d.usable(other)).select(d.key(other).alias("_key"), F.struct(*dealt.columns).alias("_row"), F.expr(f"monotonically_increasing_id() div {PACK}").alias("_pack"))
    packs = rows.repartition(default_k(a.sparkSession), "_pack").groupBy("_pack").agg(F.collect_list(F.struct("_key", "_row")).alias("_rows"))
    slot = lambda i: F.coalesce(F.get("_rows", F.lit(i))["_key"], F.get("_rows", F.lit(0))["_key"], F.lit(0).cast(d.sql))
    packs = packs.select("_rows", *(slot(i).alias(f"_k{i}") for i in range(PACK)))
    within = [(F.col("_low") <= F.col(f"_k{i}")) & (F.col(f"_k{i}") <= F.col("_high")) for i in range(PACK)]
    found = held.hint("broadcast").join(packs, reduce(or_, within)).select(*held.columns, F.explode("_rows").alias("_one"))
    return found.select(*(F.col(c) for c in held.columns if c not in ("_low", "_high")), "_one._row.*").where(_on(r, s, spec, F.col, F.col)).select(*a.columns, *b.columns)


def _native_groups(r: DataFrame, s: DataFrame, a: DataFrame, b: DataFrame, on: Column, spec: BandSpec) -> DataFrame:
    """Spark's equality join: the outer rows of a large group are dealt into slices by their contents, its inner rows come to each slice."""
    both = set(r.columns) & set(s.columns)
    left, right = [f"r_{x}" if x in both else x for x, _ in spec.equi_pairs], [f"s_{y}" if y in both else y for _, y in spec.equi_pairs]
    size = b.groupBy(*(b[c].alias(f"_g{i}") for i, c in enumerate(right))).agg(F.ceil(F.count("*") / GROUP_ROWS).cast("int").alias("_m")).where("_m > 1")
    if size.isEmpty():
        return a.join(b, on)
    m, n = F.coalesce("_m", F.lit(1)), 4 * default_k(r.sparkSession)
    of = lambda x, names: x.join(F.broadcast(size), [x[c] == size[f"_g{i}"] for i, c in enumerate(names)], "left")
    x = of(a, left).select(*a.columns, F.explode(F.sequence(F.lit(0), m - 1)).alias("_u")).repartition(n, *left, "_u")
    y = of(b, right).select(*b.columns, F.pmod(F.xxhash64(*b.columns), m).cast("int").alias("_v")).repartition(n, *right, "_v")
    return x.join(y, on & (x["_u"] == y["_v"])).drop("_u", "_v")


def _blocks(n_inner: int, n_outer: int, inner_bytes: int, k: int) -> tuple[int, int]:
    """Into how many blocks nested loops deal either side: no pair of blocks has too many pairs or too large an inner side, and as few copies as can be."""
    pairs = n_inner * n_outer
    tasks = max(1, -(-pairs // BLOCK_PAIRS), min(k, -(-pairs // FEW_PAIRS)))
    p = max(1, -(-inner_bytes // BLOCK_BYTES), round(math.sqrt(tasks * n_inner / max(1, n_outer))))
    return p, -(-tasks // p)


def nested_loop_band_join(r: DataFrame, s: DataFrame, spec: BandSpec, blocks: tuple[int, int] | None = None) -> DataFrame:
    """All pairs, then the predicate: the baseline, in time quadratic in the rows.

    Both sides are dealt into blocks by their contents, and a task compares every inner row of one block with every outer row of another.
    """
    if spec.equi:  # pairs of the same group only, which is Spark's equality join
        a, b, on = _plain(r, s, spec)
        return a.crossJoin(b).where(on)
    two = sides(r, s, spec)
    if blocks is None:
        n, size = two.inner.agg(F.count("*"), F.sum(row_bytes(two.inner, "r"))).first()
        blocks = _blocks(n, two.outer.count(), size or 0, default_k(r.sparkSession))
    p, q = blocks
    part = lambda c, n: F.pmod(F.xxhash64(c), F.lit(n)).cast("int")
    inner = two.inner.withColumn("_bkt", F.explode(F.sequence(part("r", p) * q, part("r", p) * q + (q - 1))))
    outer = two.outer.where("_x <= _y").withColumn("_bkt", F.explode(F.sequence(part("s", q), part("s", q) + (p - 1) * q, F.lit(q))))
    return two.result(_tagged(two, inner, outer, p * q, ordered=None).mapInArrow(kernels.compare_all(), _schema(two)))


def equality_band_join(r: DataFrame, s: DataFrame, spec: BandSpec, hint: str | None = None) -> DataFrame:
    """Equal columns first: Spark's own equality join (with its handling of skew), the band as its condition."""
    if not spec.equi:
        raise ValueError("the spec has no equal columns")
    a, b, on = _plain(r, s, spec)
    return a.join(b.hint(hint) if hint else b, on)


def equi_hash_join(r: DataFrame, s: DataFrame, spec: BandSpec) -> DataFrame:
    """The contrast at c1 = c2 = 0: hash buckets and look-up in place of sorted partitions and bisection."""
    if not spec.is_equality:
        raise ValueError("only a band of width 0 is an equality join")
    a, b, on = _plain(r, s, spec)
    both = set(r.columns) & set(s.columns)
    left, right = (f"r_{spec.left}" if spec.left in both else spec.left), (f"s_{spec.right}" if spec.right in both else spec.right)
    return a.join(b.hint("shuffle_hash"), (a[left] == b[right]) & on)


def grid_band_join(r: DataFrame, s: DataFrame, spec: BandSpec, cell=None) -> DataFrame:
    """Cells of fixed width and an equality join on them: all within generated code, but a crowded cell is one task's."""
    two = sides(r, s, spec)
    d = two.domain
    width = cell or max(d.width(spec.c1) + d.width(spec.c2), 1 if d.kind != "double" else 1e-9)
    at = lambda c: F.floor(F.col(c) / F.lit(width)).cast("bigint")
    inner = two.inner.withColumn("_cell", at("_x"))
    outer = two.outer.withColumn("_cell", F.explode(F.sequence(at("_x"), at("_y"))))
    return two.result(inner.join(outer.select("_cell", "s"), "_cell").select("r", "s"))


def hash_partition_band_join(r: DataFrame, s: DataFrame, spec: BandSpec, k: int = 8) -> DataFrame:
    """Buckets by hash without overlap: wrong unless the band is an equality; kept as a negative control for tests."""
    two = sides(r, s, spec)
    inner = two.inner.withColumn("_bkt", F.pmod(F.xxhash64("_x"), F.lit(k)).cast("int"))
    outer = two.outer.withColumn("_bkt", F.pmod(F.xxhash64("_z"), F.lit(k)).cast("int"))
    return two.result(_tagged(two, inner, outer, k).mapInArrow(kernels.probe_sorted(), _schema(two)))


def cell_band_join(r: DataFrame, s: DataFrame, spec: BandSpec, k: int | None = None, n: int | None = None, seed: int = 0, splits: list | None = None) -> DataFrame:
    """Sampled buckets, and within them cells as wide as the band that meet by equality: generated code alone, no Python."""
    two = sides(r, s, spec)
    k = k or default_k(r.sparkSession)
    splits = splits_for(two, k, n or default_n(k), seed) if splits is None else splits
    inner, outer, _ = _routed(two, splits, True, None)
    d = two.domain
    width = max(d.width(spec.c1) + d.width(spec.c2), 1 if d.kind != "double" else 1e-9)
    at = lambda c: F.floor(F.col(c) / F.lit(width)).cast("bigint")
    cells = outer.select("_bkt", F.explode(F.sequence(at("_x"), at("_y"))).alias("_cell"), "s")
    return two.result(inner.withColumn("_cell", at("_x")).join(cells, ["_bkt", "_cell"]).select("r", "s"))


def _lexical(c: Column, g: Column, splits: list[tuple]) -> Column:
    """Number of splits (g, x) that are not above the pair, by bisection."""

    def half(low: int, high: int) -> Column:
        if low == high:
            return F.lit(low)
        mid = (low + high) // 2
        group, value = splits[mid]
        return F.when((g < F.lit(group)) | ((g == F.lit(group)) & (c < F.lit(value))), half(low, mid)).otherwise(half(mid + 1, high))

    return half(0, len(splits))


def grouped_band_join(r: DataFrame, s: DataFrame, spec: BandSpec, k: int | None = None, n: int | None = None, seed: int = 0, most_rows: int | None = None) -> DataFrame:
    """Equal columns and a band: buckets are ranges of the pair (equal columns, key), so neither a large group nor all its pairs meet in one task.

    Equal columns go by a 64-bit hash, whose order is as good as any; the canonical predicate tells groups apart that share one.
    """
    if not spec.equi:
        raise ValueError("the spec has no equal columns")
    two = sides(r, s, spec)
    k = k or default_k(r.sparkSession)
    there = lambda side, names: F.lit(True) if not names else sum((F.col(side)[c].isNull().cast("int") for c in names), F.lit(0)) == 0
    left, right = [a for a, _ in spec.equi_pairs], [b for _, b in spec.equi_pairs]
    kinds = [r.schema[a].dataType for a in left]
    inner = two.inner.where(there("r", left)).withColumn("_g", F.xxhash64(*(F.col("r")[c] for c in left)))
    outer = two.outer.where(there("s", right)).withColumn("_g", F.xxhash64(*(F.col("s")[c].cast(t) for c, t in zip(right, kinds, strict=True)))).where("_x <= _y")
    h = F.xxhash64("_g", "_x", F.lit(seed))
    got = sorted(tuple(x) for x in sampling.least_hashes(inner.select("_g", "_x", h.alias("_h")), n or default_n(k)).select("_g", "_x").collect())
    splits = sorted({got[len(got) * i // k] for i in range(1, k)}) if got else []
    routed = inner.withColumn("_bkt", _lexical(F.col("_x"), F.col("_g"), splits))
    # rows of one pair beyond a share are dealt by their contents, as are heavy buckets of the plain methods
    size = routed.groupBy("_bkt").agg(F.count("*").alias("n")).collect()  # a row for each bucket
    limit = most_rows or max(1, -(-4 * sum(x["n"] for x in size) // max(1, len(size))))
    rows, total = [], 0
    for b, m in sorted(tuple(x) for x in size):
        rows.append((b, total, -(-m // limit)))
        total += rows[-1][2]
    frame = F.broadcast(r.sparkSession.createDataFrame(rows, "_bkt int, _base int, _m int"))
    a = routed.join(frame, "_bkt").select((F.col("_base") + F.pmod(F.xxhash64("r"), F.col("_m"))).cast("int").alias("_bkt"), "_g", "_x", "r")
    ends = outer.withColumns({"_b1": _lexical(F.col("_x"), F.col("_g"), splits), "_b2": _lexical(F.col("_y"), F.col("_g"), splits)})
    met = ends.withColumn("_bkt", F.explode(F.sequence("_b1", "_b2"))).join(frame, "_bkt")
    b = met.select(F.explode(F.sequence(F.col("_base"), F.col("_base") + F.col("_m") - 1)).alias("_bkt"), "_g", "_x", "_y", "_z", "s")
    return two.result(_tagged(two, a, b, total, "_g").mapInArrow(kernels.probe_sorted(), _schema(two)))


def _largest_group(r: DataFrame, spec: BandSpec, n: int = 1000) -> float:
    """Share of the most frequent equal columns among n sampled rows."""
    rows = r.select(F.xxhash64(*(a for a, _ in spec.equi_pairs)).alias("g"), F.xxhash64(F.struct("*")).alias("_h"))
    got = sampling.least_hashes(rows, n).groupBy("g").count().agg(F.max("count"), F.sum("count")).first()
    return (got[0] or 0) / (got[1] or 1)


def swapped_band_join(r: DataFrame, s: DataFrame, spec: BandSpec, join, **options) -> DataFrame:
    """The same rows and columns with S as the inner relation."""
    both = set(r.columns) & set(s.columns)
    plain = replace(spec, residual=None).swap()
    out = join(s, r, plain, **options)
    mine = [F.col(f"s_{c}" if c in both else c).alias(f"r_{c}" if c in both else c) for c in r.columns]
    out = out.select(*mine, *(F.col(f"r_{c}" if c in both else c).alias(f"s_{c}" if c in both else c) for c in s.columns))
    return out.where(spec.residual) if spec.residual else out


def band_join(r: DataFrame, s: DataFrame, spec: BandSpec, strategy: str = "auto", **options) -> DataFrame:
    """auto: the cost model chooses among the partitioned methods, sort-merge and a resident inner side, and which side is the inner one.

    Equal columns go to Spark's equality join if no group is large, else to ranges of the pair of group and key; a band of width 0 is an equality.
    """
    if strategy != "auto":
        return STRATEGIES[strategy](r, s, spec, **options)
    if spec.equi:
        large = _largest_group(r, spec) > 1 / default_k(r.sparkSession) / 4
        return grouped_band_join(r, s, spec, **options) if large else equality_band_join(r, s, spec)
    if spec.is_equality:
        return native_band_join(r, s, spec) if spec.resolve(r, s).kind == "double" else equi_hash_join(r, s, spec)
    plan = plan_join(r, s, spec, options.pop("budget", RESIDENT_BYTES), options.pop("fraction", None))
    return run_plan(r, s, spec, plan, **options)


def run_plan(r: DataFrame, s: DataFrame, spec: BandSpec, plan: JoinPlan, **options) -> DataFrame:
    if plan.method == "sortmerge":
        join, more = sortmerge_band_join, {}
    elif plan.method == "resident":
        join, more = resident_band_join, {}
    else:
        join, more = STRATEGIES[plan.method], {"k": plan.k, "n": plan.n}
    if plan.swap:
        return swapped_band_join(r, s, spec, join, **more, **options)
    return join(r, s, spec, **more, **options)


STRATEGIES = {
    "grace": grace_band_join, "hybrid": hybrid_band_join, "parallel": parallel_band_join, "resident": resident_band_join, "sm_fused": sortmerge_band_join,
    "sm_unfused": lambda r, s, spec, **o: sortmerge_band_join(r, s, spec, fused=False, **o), "sm_backup": lambda r, s, spec, **o: sortmerge_backup(r, s, spec, **o)[0],
    "cogroup": lambda r, s, spec, **o: dualsorted_band_join(r, s, spec, sort_outer=False, **o), "cell": cell_band_join, "grouped": grouped_band_join, "dual": dualsorted_band_join, "nested": nested_loop_band_join, "native": native_band_join, "grid": grid_band_join,
}
