"""Measures of a band join's input, plan and result, as DataFrames."""

from __future__ import annotations

import math
import time

from pyspark.sql import Column, DataFrame
from pyspark.sql import functions as F

from bandspark import sampling
from bandspark.operators.joins import default_n
from bandspark.routing import Sides, replication_factor, route_inner, route_outer, sides
from bandspark.spec import BandSpec


def bucket_sizes(r: DataFrame, s: DataFrame, spec: BandSpec, splits: list) -> DataFrame:
    """(bucket, inner_rows, outer_rows): rows of each side after routing, before any range filter."""
    two = sides(r, s, spec)
    a = route_inner(two.inner, splits).groupBy(F.col("_bkt").alias("bucket")).agg(F.count("*").alias("inner_rows"))
    b = route_outer(two.outer, splits).groupBy(F.col("_bkt").alias("bucket")).agg(F.count("*").alias("outer_rows"))
    return a.join(b, "bucket", "full").na.fill(0)


def filter_rate(r: DataFrame, s: DataFrame, spec: BandSpec) -> DataFrame:
    """(outer_rows, surviving, discarded_share): what the global range of R leaves of S."""
    two = sides(r, s, spec)
    low, high = two.inner.agg(F.min("_x"), F.max("_x")).first()
    n = s.agg(F.count("*").alias("outer_rows"))
    left = (two.pruned(low, high) if low is not None else two.outer.limit(0)).agg(F.count("*").alias("surviving"))
    return n.join(left).select("outer_rows", "surviving", (1 - F.col("surviving") / F.col("outer_rows")).alias("discarded_share"))


def replication(r: DataFrame, s: DataFrame, spec: BandSpec, splits: list) -> DataFrame:
    return replication_factor(sides(r, s, spec).outer, splits)


def output_skew(joined: DataFrame, key: Column, splits: list) -> DataFrame:
    """(sites, rows, max_rows, skew): the largest site's share of the result over the mean, less 1."""
    k = len(splits) + 1
    per = joined.groupBy(sampling.bucket_of(key, splits).alias("site")).agg(F.count("*").alias("n"))
    return per.agg(F.lit(k).alias("sites"), F.sum("n").alias("rows"), F.max("n").alias("max_rows"), (F.max("n") * k / F.sum("n") - 1).alias("skew"))


def predicted_skew(n: int, k: int) -> float:
    """Largest of k sampled buckets over the mean, less 1, by order statistics of uniform samples."""
    return math.sqrt(k / n) * math.sqrt(2 * math.log(max(k, 2)))


def coverage(r: DataFrame, a: Column, k: int, n: int, seeds: range) -> DataFrame:
    """(seed, max_error, within): how often sampled splits keep the guaranteed distance (wanted: 99 % of seeds)."""
    out = None
    for seed in seeds:
        splits = sampling.split_vector([x[0] for x in sampling.sample_exact(r, a, n, seed).collect()], k)
        row = sampling.split_errors(r, a, splits).agg(F.lit(seed).alias("seed"), F.max("error").alias("max_error")).withColumn("within", F.col("max_error") <= sampling.ks_halfwidth(n))
        out = row if out is None else out.unionByName(row)
    return out


def match_profile(joined: DataFrame, r_key: str, s_key: str) -> DataFrame:
    """(rows, inner_matched, outer_matched, per_inner, per_outer)."""
    return joined.agg(F.count("*").alias("rows"), F.count_distinct(r_key).alias("inner_matched"), F.count_distinct(s_key).alias("outer_matched")).select("*", (F.col("rows") / F.col("inner_matched")).alias("per_inner"), (F.col("rows") / F.col("outer_matched")).alias("per_outer"))


def timed(make) -> float:
    """Seconds to make every row of make()."""
    from bandspark.sources.tables import drain

    began = time.perf_counter()
    drain(make())
    return time.perf_counter() - began


def speedup(seconds: dict[int, float]) -> dict[int, float]:
    first = seconds[min(seconds)]
    return {p: first / s for p, s in seconds.items()}


def scaleup(seconds: dict[int, float]) -> dict[int, float]:
    """Time over that of one site, work growing with the sites: 1 is ideal."""
    first = seconds[min(seconds)]
    return {p: s / first for p, s in seconds.items()}


def sampling_time(r: DataFrame, s: DataFrame, spec: BandSpec, k: int, n: int | None = None) -> dict[str, float]:
    """Seconds of the sampling job and of the whole join, and the first's share."""
    from bandspark.operators.joins import grace_band_join, splits_for

    began = time.perf_counter()
    splits = splits_for(sides(r, s, spec), k, n or default_n(k))
    sample = time.perf_counter() - began
    rest = timed(lambda: grace_band_join(r, s, spec, k, splits=splits))
    return {"sampling": sample, "total": sample + rest, "share": sample / (sample + rest)}


def short_circuit(two: Sides, splits: list, p: int) -> DataFrame:
    """(sites, rows, stay, share): routed outer rows whose bucket lies on the site that stores them, for rows dealt out by their contents; 1/p is expected."""
    stored = F.pmod(F.xxhash64("s"), F.lit(p))
    rows = route_outer(two.outer.withColumn("_site", stored).withColumn("s", F.struct("_site", "s")), splits)
    same = (F.col("s._site") == F.col("_bkt")).cast("long")
    return rows.agg(F.lit(p).alias("sites"), F.count("*").alias("rows"), F.sum(same).alias("stay")).withColumn("share", F.col("stay") / F.col("rows"))


def startup_operators(p: int) -> int:
    """Operators that one scheduler starts on p sites: two scans, the join, the store and the sampling on each."""
    return 5 * p


def window_rows(s: DataFrame, spec: BandSpec, splits: list | None = None) -> DataFrame:
    """(windows, max_rows, avg_rows): outer rows within one band of an outer row, which is what sort-merge holds at once."""
    from bandspark.routing import occupancy

    two = sides(s, s, BandSpec(spec.right, spec.right, spec.c1, spec.c2))
    d = two.domain
    return occupancy(two.inner.select("_x"), "_x", d.width(spec.c1) + d.width(spec.c2), splits)


def stage_measures(spark: SparkSession, path: str) -> DataFrame:
    """(stage, tasks, rows_read, shuffle_read, shuffle_written, spilled, peak_memory, median_ms, max_ms) of an event log, whose path may name a folder."""
    schema = (
        "Event string, `Stage ID` long, `Task Info` struct<`Launch Time`: long, `Finish Time`: long>, `Task Metrics` struct<`Memory Bytes Spilled`: long, `Disk Bytes Spilled`: long, `Peak Execution Memory`: long,"
        " `Input Metrics`: struct<`Records Read`: long>, `Shuffle Read Metrics`: struct<`Remote Bytes Read`: long, `Local Bytes Read`: long>, `Shuffle Write Metrics`: struct<`Shuffle Bytes Written`: long>>"
    )
    m = F.col("Task Metrics")
    tasks = spark.read.schema(schema).json(path).where("Event = 'SparkListenerTaskEnd'").select(
        F.col("Stage ID").alias("stage"), m["Input Metrics"]["Records Read"].alias("read"), (m["Shuffle Read Metrics"]["Remote Bytes Read"] + m["Shuffle Read Metrics"]["Local Bytes Read"]).alias("in"),
        m["Shuffle Write Metrics"]["Shuffle Bytes Written"].alias("out"), (m["Memory Bytes Spilled"] + m["Disk Bytes Spilled"]).alias("spill"), m["Peak Execution Memory"].alias("peak"),
        (F.col("Task Info")["Finish Time"] - F.col("Task Info")["Launch Time"]).alias("ms"),
    )
    return tasks.groupBy("stage").agg(
        F.count("*").alias("tasks"), F.sum("read").alias("rows_read"), F.sum("in").alias("shuffle_read"), F.sum("out").alias("shuffle_written"), F.sum("spill").alias("spilled"),
        F.max("peak").alias("peak_memory"), F.percentile("ms", F.lit(0.5)).alias("median_ms"), F.max("ms").alias("max_ms"),
    )
