"""Buckets of the inner relation, replicas of the outer one, and the range vector between them."""

from __future__ import annotations

import math
from dataclasses import dataclass

from pyspark.sql import Column, DataFrame, Window
from pyspark.sql import functions as F
from pyspark.sql import types as T

from bandspark.sampling import bucket_of
from bandspark.spec import BandSpec, Domain


@dataclass
class Sides:
    """Both relations as (_x, r) and (_z, _x, _y, s): the inner key, and the outer key with the inner values it can match."""

    domain: Domain
    inner: DataFrame
    outer: DataFrame
    r_names: list[str]
    s_names: list[str]
    s: DataFrame | None = None
    r: DataFrame | None = None

    def pruned(self, low, high) -> DataFrame:
        """The outer rows that inner values from low to high can match; literals on the outer column itself reach the scan."""
        outer = self.outer if self.s is None else _outer(pushed_range(self.s, self.domain.spec, self.domain, low, high), self.domain)
        return outer.where((F.col("_y") >= F.lit(low)) & (F.col("_x") <= F.lit(high)))

    def result(self, joined: DataFrame) -> DataFrame:
        """Concatenated rows that satisfy the canonical predicate; names on both sides get r_ and s_."""
        spec = self.domain.spec
        both = set(self.r_names) & set(self.s_names)
        keep = self.domain.predicate(F.col("r")[spec.left], F.col("s")[spec.right])
        for a, b in spec.equi_pairs:
            keep &= F.col("r")[a] == F.col("s")[b]
        rows = joined.where(keep).select(
            *(F.col("r")[c].alias(f"r_{c}" if c in both else c) for c in self.r_names), *(F.col("s")[c].alias(f"s_{c}" if c in both else c) for c in self.s_names)
        )
        return rows.where(spec.residual) if spec.residual else rows


def _outer(s: DataFrame, d: Domain) -> DataFrame:
    key = d.key(F.col(d.spec.right))
    low, high = d.interval(key)
    return s.where(d.usable(F.col(d.spec.right))).select(key.alias("_z"), low.alias("_x"), high.alias("_y"), F.struct(*s.columns).alias("s"))


def sides(r: DataFrame, s: DataFrame, spec: BandSpec) -> Sides:
    d = spec.resolve(r, s)
    inner = r.where(d.usable(F.col(spec.left))).select(d.key(F.col(spec.left)).alias("_x"), F.struct(*r.columns).alias("r"))
    return Sides(d, inner, _outer(s, d), r.columns, s.columns, s, r)


def row_bytes(df: DataFrame, name: str) -> Column:
    """Bytes of a column's values, within generated code: fixed kinds by their type, texts by their length, nested ones by their text."""

    def size(c: Column, t: T.DataType) -> Column:
        if isinstance(t, T.StructType):
            return sum((size(c[f.name], f.dataType) for f in t.fields), F.lit(8))
        if isinstance(t, (T.StringType, T.BinaryType)):
            return F.coalesce(F.octet_length(c), F.lit(0)) + 8
        return F.coalesce(F.octet_length(F.to_json(F.struct(c))), F.lit(0)) if isinstance(t, (T.ArrayType, T.MapType)) else F.lit(8)

    return size(F.col(name), df.schema[name].dataType).cast("long")


def route_inner(inner: DataFrame, splits: list) -> DataFrame:
    """Each inner row in the one bucket its key lies in; a split value belongs to the bucket on its right."""
    return inner.withColumn("_bkt", bucket_of(F.col("_x"), splits))


def bucket_interval(splits: list) -> tuple[Column, Column]:
    return bucket_of(F.col("_x"), splits), bucket_of(F.col("_y"), splits)


def route_outer(outer: DataFrame, splits: list) -> DataFrame:
    """Each outer row in every bucket that its interval meets; most meet one and are not exploded further."""
    low, high = bucket_interval(splits)
    rows = outer.withColumns({"_b1": low, "_b2": high}).where("_x <= _y")
    return rows.withColumn("_bkt", F.explode(F.when(F.col("_b1") == F.col("_b2"), F.array("_b1")).otherwise(F.sequence("_b1", "_b2")))).drop("_b1", "_b2")


def replication_factor(outer: DataFrame, splits: list) -> DataFrame:
    """(rows, routed, factor): replicas per outer row, which grow with the band."""
    low, high = bucket_interval(splits)
    n = outer.agg(F.count("*").alias("rows"), F.coalesce(F.sum((high - low + 1).cast("long")), F.lit(0)).alias("routed"))
    return n.withColumn("factor", F.col("routed") / F.col("rows"))


def range_vector(routed: DataFrame) -> DataFrame:
    """(_bkt, _low, _high, _n, _bytes): the actual ends and the size of each bucket of the inner relation, in one pass."""
    return routed.groupBy("_bkt").agg(*_vector_columns(routed))


def _vector_columns(routed: DataFrame) -> list[Column]:
    return [F.min("_x").alias("_low"), F.max("_x").alias("_high"), F.count("*").alias("_n"), F.sum(row_bytes(routed, "r")).alias("_bytes")]


def range_vector_and_rows(routed: DataFrame, homes: range) -> DataFrame:
    """The range vector with, beside each bucket of homes, its rows: for buckets known to be small, both in one pass."""
    mine = F.when(F.col("_bkt").between(homes.start, homes.stop - 1), F.struct("_x", "r"))
    return routed.groupBy("_bkt").agg(*_vector_columns(routed), F.collect_list(mine).alias("_rows"))


@dataclass
class Slices:
    """A collected range vector (one row a bucket), and how heavy buckets are dealt into slices."""

    rows: list[tuple]
    total: int

    @classmethod
    def of(cls, vector: DataFrame | list[tuple], most_rows: int | None) -> Slices:
        got = vector if isinstance(vector, list) else sorted(tuple(x) for x in vector.collect())
        limit = most_rows or max(1, math.ceil(4 * sum(x[3] for x in got) / max(1, len(got))))
        out, base = [], 0
        for b, low, high, n, *_ in got:
            m = max(1, math.ceil(n / limit))
            out.append((b, low, high, base, m))
            base += m
        return cls(out, base)

    def frame(self, like: DataFrame) -> DataFrame:
        kind = like.schema["_x"].dataType.simpleString()
        return F.broadcast(like.sparkSession.createDataFrame(self.rows, f"_bkt int, _low {kind}, _high {kind}, _base int, _m int"))

    def inner(self, routed: DataFrame) -> DataFrame:
        """Rows of a heavy bucket spread over its slices by their contents."""
        rows = routed.join(self.frame(routed), "_bkt")
        return rows.select("_x", "r", (F.col("_base") + F.pmod(F.xxhash64("r"), F.col("_m"))).cast("int").alias("_bkt"))

    def outer(self, routed: DataFrame, filtered: bool = True) -> DataFrame:
        """Rows that some inner row of the bucket can match, once for each of its slices."""
        rows = routed.join(self.frame(routed), "_bkt")
        if filtered:
            rows = rows.where("_x <= _high AND _y >= _low")
        last = F.col("_base") + F.col("_m") - 1
        return rows.select("_z", "_x", "_y", "s", F.explode(F.when(F.col("_m") == 1, F.array("_base")).otherwise(F.sequence("_base", last))).alias("_bkt"))


def pushed_range(s: DataFrame, spec: BandSpec, domain: Domain, low, high) -> DataFrame:
    """The global range as literals on the outer column itself, so that it reaches the scan and prunes row groups."""
    if domain.kind == "long":
        return s.where((F.col(spec.right) >= F.lit(int(low) - spec.c1)) & (F.col(spec.right) <= F.lit(int(high) + spec.c2)))
    if domain.kind == "double":
        a, b = float(low) - float(spec.c1), float(high) + float(spec.c2)
        return s.where((F.col(spec.right) >= F.lit(a - abs(a) * 2**-48)) & (F.col(spec.right) <= F.lit(b + abs(b) * 2**-48)))
    return s


def occupancy(df: DataFrame, key: str, width, splits: list | None = None) -> DataFrame:
    """(windows, max_rows, avg_rows): how many rows share one window of the band's width that starts at a row.

    With splits the windows are counted bucket by bucket over routed rows, never over the whole relation in one task.
    """
    base = df.select(F.col(key).alias("_x")).where("_x IS NOT NULL")
    if not splits:
        counted = base.select(F.count("*").over(Window.orderBy("_x").rangeBetween(0, width)).alias("n"))
    else:
        homes = bucket_of(F.col("_x"), splits)
        lowest = bucket_of(F.col("_x") - F.lit(width), splits)
        routed = base.withColumns({"_home": homes, "_low": lowest}).withColumn("_bkt", F.explode(F.sequence("_low", "_home")))
        counted = routed.withColumn("n", F.count("*").over(Window.partitionBy("_bkt").orderBy("_x").rangeBetween(0, width))).where("_home = _bkt").select("n")
    return counted.agg(F.count("*").alias("windows"), F.max("n").alias("max_rows"), F.avg("n").alias("avg_rows"))
