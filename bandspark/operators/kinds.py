"""Join kinds around the inner band join, counts, nearest matches, and wider predicates."""

from __future__ import annotations

from dataclasses import replace

from pyspark.sql import DataFrame
from pyspark.sql import functions as F
from pyspark.sql import types as T

from bandspark import kernels
from bandspark.operators.joins import _routed, _tagged, band_join, default_k, default_n, splits_for
from bandspark.routing import sides
from bandspark.spec import BandSpec

RID, SID = "_rid", "_sid"


def _numbered(df: DataFrame, name: str, key: str | None) -> DataFrame:
    """A number for each row: the key if it is unique, or one that is stored so that retries agree."""
    if key:
        return df.withColumn(name, F.col(key))
    from bandspark.sources.tables import stored

    return stored(df.withColumn(name, F.monotonically_increasing_id()), "numbered")


def band_join_kind(r: DataFrame, s: DataFrame, spec: BandSpec, how: str, r_key: str | None = None, s_key: str | None = None, **options) -> DataFrame:
    """left, right, full, left_semi, left_anti, right_semi, right_anti over any method of band_join.

    Matches are found on numbered keys alone; numbers of rows with a match meet the rows in a semi or anti join, so neither
    replicas of S nor rows that a range filter cut can be counted twice or lost.
    """
    if how == "inner":
        return band_join(r, s, spec, **options)
    r2, s2 = _numbered(r, RID, r_key), _numbered(s, SID, s_key)
    extra_r, extra_s = [a for a, _ in spec.equi_pairs], [b for _, b in spec.equi_pairs]
    narrow = replace(spec, left="_l", right="_r", equi=tuple((f"_ea{i}", f"_eb{i}") for i in range(len(extra_r))))
    a = r2.select(RID, F.col(spec.left).alias("_l"), *(F.col(c).alias(f"_ea{i}") for i, c in enumerate(extra_r)))
    b = s2.select(SID, F.col(spec.right).alias("_r"), *(F.col(c).alias(f"_eb{i}") for i, c in enumerate(extra_s)))
    if spec.residual:
        raise ValueError("a residual predicate is for inner joins")
    if how in ("left_semi", "left_anti", "right_semi", "right_anti"):
        left = how.startswith("left")
        if spec.equi or spec.closed != "both":
            met = band_join(a, b, narrow, **options).select(RID if left else SID)
        else:  # two bisections tell whether a row has a match, and no pair is made
            counts = band_counts(b, a, narrow.swap(), options.get("k")) if left else band_counts(a, b, narrow, options.get("k"))
            met = counts.select(F.col("s")[RID if left else SID].alias(RID if left else SID))
        return r2.join(met.distinct(), RID, how).select(*r.columns) if left else s2.join(met.distinct(), SID, how.replace("right", "left")).select(*s.columns)
    if how not in ("left", "right", "full"):
        raise ValueError(f"no such kind of join: {how!r}")
    pairs = band_join(a, b, narrow, **options).select(RID, SID)
    both = set(r.columns) & set(s.columns)
    rc = [F.col(c).alias(f"r_{c}" if c in both else c) for c in r.columns]
    sc = [F.col(c).alias(f"s_{c}" if c in both else c) for c in s.columns]
    out = r2.select(RID, *rc).join(pairs, RID, "left" if how != "right" else "inner")
    out = out.join(s2.select(SID, *sc), SID, "left" if how == "left" else "right" if how == "right" else "full")
    names = [f"r_{c}" if c in both else c for c in r.columns] + [f"s_{c}" if c in both else c for c in s.columns]
    return out.select(*names)


def band_counts(r: DataFrame, s: DataFrame, spec: BandSpec, k: int | None = None, seed: int = 0, weight: str | None = None) -> DataFrame:
    """(s struct, n): inner rows that each outer row matches in a bucket, by two bisections and no pairs; zero is left out.

    weight names an inner column that says how many rows each stands for.
    """
    if spec.equi or spec.residual or spec.closed != "both":
        raise ValueError("counts are for plain closed bands")
    two = sides(r, s, spec)
    k = k or default_k(r.sparkSession)
    splits = splits_for(two, k, default_n(k), seed)
    inner, outer, total = _routed(two, splits, True, None)
    d = two.domain
    out = T.StructType([T.StructField("s", two.outer.schema["s"].dataType), T.StructField("n", T.LongType())])
    kernel = kernels.count_sorted(d.width(spec.c1), d.width(spec.c2), d.kind != "double", weight)

    def run(batches):
        yield from kernel(batches)

    return _tagged(two, inner, outer, total).mapInArrow(run, out).where("n > 0")


def band_count_join(r: DataFrame, s: DataFrame, spec: BandSpec, by: str | None = None, **options) -> DataFrame:
    """(matches), or per value of an outer column: the size of a band join that need not be made.

    Both sides are counted by value first, so a value that very many rows share is one row from then on.
    """
    inner = r.groupBy(spec.left).agg(F.count("*").alias("_m"))
    outer = s.groupBy(*dict.fromkeys([spec.right, *([by] if by else [])])).agg(F.count("*").alias("_n"))
    n = band_counts(inner, outer, spec, weight="_m", **options)
    total = F.coalesce(F.sum(F.col("n") * F.col("s._n")), F.lit(0)).alias("matches")
    return n.groupBy(F.col("s")[by].alias(by)).agg(total) if by else n.agg(total)


def band_nearest(r: DataFrame, s: DataFrame, spec: BandSpec, key: str, s_key: str, direction: str = "nearest", k: int | None = None, seed: int = 0) -> DataFrame:
    """For each inner row (by its key) the closest outer row within the band; equal distances go to the smaller s_key.

    backward: only outer values up to the inner one, forward: only those from it on.  Each bucket gives a row its neighbour below and above,
    found by bisection, and the better of a row's few candidates is an aggregate, so pairs are never made.  Bands with equal columns or a
    residual, whose neighbours may not count, rank all their pairs instead.
    """
    zero = spec.c1 * 0
    spec = replace(spec, c2=zero) if direction == "backward" else replace(spec, c1=zero) if direction == "forward" else spec
    both = set(r.columns) & set(s.columns)
    name = lambda c, side: f"{side}_{c}" if c in both else c
    d = spec.resolve(r, s)
    if spec.equi or spec.residual:
        pairs = band_join(r, s, spec)
    else:
        two = sides(s, r, spec.swap())
        k = k or default_k(r.sparkSession)
        inner, outer, total = _routed(two, splits_for(two, k, default_n(k), seed), True, None)
        schema = T.StructType([T.StructField("r", two.inner.schema["r"].dataType), T.StructField("s", two.outer.schema["s"].dataType)])
        found = _tagged(two, inner, outer, total).mapInArrow(kernels.nearest_sorted(s_key), schema)
        found = found.where(d.predicate(F.col("s")[spec.left], F.col("r")[spec.right]))
        pairs = found.select(*(F.col("s")[c].alias(name(c, "r")) for c in r.columns), *(F.col("r")[c].alias(name(c, "s")) for c in s.columns))
    gap = F.abs(d.key(F.col(name(spec.right, "s"))) - d.key(F.col(name(spec.left, "r"))))
    best = pairs.groupBy(F.col(name(key, "r")).alias("_key")).agg(F.min_by(F.struct(*pairs.columns), F.struct(gap, F.col(name(s_key, "s")))).alias("_best"))
    return best.select("_best.*")


def variable_band_join(r: DataFrame, s: DataFrame, left: str, low: str, high: str, **options) -> DataFrame:
    """Pairs with s.low <= r.left <= s.high, each outer row with an interval of its own (equal ends and point lookups included)."""
    from bandspark.operators.joins import _schema
    from bandspark.routing import Sides

    spec = BandSpec(left, low, 0, 0)
    d = spec.resolve(r, s)
    usable = d.usable(F.col(low)) & d.usable(F.col(high))
    inner = r.where(d.usable(F.col(left))).select(d.key(F.col(left)).alias("_x"), F.struct(*r.columns).alias("r"))
    outer = s.where(usable).select(d.key(F.col(low)).alias("_z"), d.key(F.col(low)).alias("_x"), d.key(F.col(high)).alias("_y"), F.struct(*s.columns).alias("s"))
    two = Sides(d, inner, outer, r.columns, s.columns)
    k = options.get("k") or default_k(r.sparkSession)
    inner, outer, total = _routed(two, splits_for(two, k, default_n(k)), True, None)
    rows = _tagged(two, inner, outer, total).mapInArrow(kernels.probe_sorted(), _schema(two))
    both = set(r.columns) & set(s.columns)
    keep = (F.col("s")[low] <= F.col("r")[left]) & (F.col("r")[left] <= F.col("s")[high])
    return rows.where(keep).select(*(F.col("r")[c].alias(f"r_{c}" if c in both else c) for c in r.columns), *(F.col("s")[c].alias(f"s_{c}" if c in both else c) for c in s.columns))


def multi_band_join(r: DataFrame, s: DataFrame, specs: list[BandSpec], **options) -> DataFrame:
    """Bands on several columns: the first partitions, the others filter."""
    both = set(r.columns) & set(s.columns)
    out = band_join(r, s, specs[0], **options)
    for spec in specs[1:]:
        d = spec.resolve(r, s)
        a = F.col(f"r_{spec.left}" if spec.left in both else spec.left)
        b = F.col(f"s_{spec.right}" if spec.right in both else spec.right)
        out = out.where(d.usable(a) & d.usable(b) & d.predicate(a, b))
    return out
