"""Samples of the inner relation's join values, split vectors, and how good they are."""

from __future__ import annotations

import math
from bisect import bisect_right

import numpy as np
from pyspark.sql import Column, DataFrame, Window
from pyspark.sql import functions as F

#: 99 % point of the Kolmogorov distribution, as published
KS_99 = 1.628


# samples: each gives a DataFrame with the one column _a


def known_bytes(df: DataFrame) -> int:
    """The optimiser's estimate of a relation's size, very large if it knows nothing; no job runs."""
    return int(str(df._jdf.queryExecution().optimizedPlan().stats().sizeInBytes()))


def least_hashes(rows: DataFrame, n: int) -> DataFrame:
    """The n rows with the least _h.

    Where the scan's tasks would send n rows each to one place, a first cut by the count leaves a few more than n in all; of more than a million
    these few stay, so that no task has to order them.
    """
    if n * (known_bytes(rows) >> 27) > 1_000_000:
        count = rows.count()
        share = min(1.0, (n + 6 * math.sqrt(n) + 20) / max(count, 1))  # fewer than n pass once in a thousand million times
        if share < 0.5:
            rows = rows.where(F.col("_h") < F.lit(-(1 << 63) + int(share * 2.0**64)))
            if n > 1_000_000:
                return rows
    return rows.orderBy(*rows.columns[::-1]).limit(n)


def sample_exact(r: DataFrame, a: Column, n: int, seed: int = 0, key: str | None = None) -> DataFrame:
    """n rows, the least by a hash of the key (or of the whole row): the same rows under any partitioning."""
    h = F.xxhash64(F.col(key) if key else F.struct("*"), F.lit(seed))
    return least_hashes(r.select(a.alias("_a"), h.alias("_h")).where("_a IS NOT NULL"), n).select("_a")


def sample_bernoulli(r: DataFrame, a: Column, fraction: float, seed: int = 0) -> DataFrame:
    """Each row by a coin that depends on its contents, so that retries and layouts agree."""
    coin = F.pmod(F.xxhash64(F.struct("*"), F.lit(seed)), F.lit(1 << 30))
    return r.where(coin < int(fraction * (1 << 30))).select(a.alias("_a")).where("_a IS NOT NULL")


def random_keys(n: int, low: int, high: int, seed: int = 0) -> list[int]:
    """n keys in [low, high], with replacement, the same on every node that has the seed."""
    return np.random.default_rng(seed).integers(low, high, n, endpoint=True).tolist()


def sample_by_key(r: DataFrame, key: str, a: Column, n: int, seed: int = 0, low: int | None = None, high: int | None = None) -> DataFrame:
    """Rows under n random keys; a key drawn twice counts twice."""
    if low is None or high is None:
        low, high = r.agg(F.min(key), F.max(key)).first()
    if low is None:
        return r.select(a.alias("_a")).limit(0)
    drawn = r.sparkSession.createDataFrame([(k,) for k in random_keys(n, low, high, seed)], "_k long")
    return r.select(F.col(key).cast("long").alias("_k"), a.alias("_a")).join(F.broadcast(drawn), "_k").select("_a").where("_a IS NOT NULL")


def sample_pages(r: DataFrame, a: Column, n_pages: int, rows_per_page: int = 43, seed: int = 0) -> DataFrame:
    """All rows of n pages of a Parquet relation: one page read gives rows_per_page samples, if values are not clustered."""
    page = F.struct(F.col("_metadata.file_path").alias("f"), F.floor(F.col("_metadata.row_index") / rows_per_page).alias("p"))
    paged = r.select(a.alias("_a"), page.alias("_p"))
    chosen = paged.select("_p").distinct().orderBy(F.xxhash64("_p", F.lit(seed))).limit(n_pages)
    return paged.join(F.broadcast(chosen), "_p").select("_a").where("_a IS NOT NULL")


def page_design_effect(r: DataFrame, a: Column, rows_per_page: int = 43) -> DataFrame:
    """Intra-page correlation and the factor by which page samples are worth less than row samples (1: nothing lost)."""
    page = F.struct(F.col("_metadata.file_path"), F.floor(F.col("_metadata.row_index") / rows_per_page))
    per = r.select(a.cast("double").alias("x"), page.alias("p")).groupBy("p").agg(F.count("x").alias("n"), F.avg("x").alias("m"), F.var_pop("x").alias("v"))
    total = per.agg(F.sum("n").alias("n"), (F.sum(F.col("n") * F.col("v")) / F.sum("n")).alias("within"), (F.sum(F.col("n") * F.col("m") ** 2) / F.sum("n") - (F.sum(F.col("n") * F.col("m")) / F.sum("n")) ** 2).alias("between"), F.avg("n").alias("size"))
    rho = (F.col("between") - F.col("within") / (F.col("size") - 1)) / F.nullif(F.col("between") + F.col("within"), F.lit(0.0))
    return total.select(rho.alias("correlation"), F.greatest(F.lit(1.0), 1 + (F.col("size") - 1) * rho).alias("design_effect"))


def fragment_catalog(r: DataFrame, key: str) -> DataFrame:
    """(fragment, low, high, rows) of the key on each partition."""
    return r.groupBy(F.spark_partition_id().alias("fragment")).agg(F.min(key).alias("low"), F.max(key).alias("high"), F.count("*").alias("rows"))


def sample_parallel(r: DataFrame, key: str, a: Column, n: int, low: int, high: int, seed: int = 0, use_catalog: bool = True) -> DataFrame:
    """Every fragment draws the same keys and keeps those it stores: a global sample whatever the declustering.

    With the catalog, the drawn keys go to the scan as a filter, whose statistics of each file and row group say which of them can hold
    any; without it every fragment is searched, with the same result.
    """
    if use_catalog:
        r = r.where(F.col(key).isin(*sorted(set(random_keys(n, low, high, seed)))))
    return sample_by_key(r, key, a, n, seed, low, high)


def failed_probes(r: DataFrame, key: str, n: int, low: int, high: int, seed: int = 0) -> DataFrame:
    """(fragment, probes, failed) with and without a catalog of key ranges: what same-seed sampling costs each fragment."""
    keys = r.sparkSession.createDataFrame([(k,) for k in random_keys(n, low, high, seed)], "k long")
    cat = fragment_catalog(r, key)
    held = r.select(F.spark_partition_id().alias("fragment"), F.col(key).cast("long").alias("k")).join(F.broadcast(keys), "k").groupBy("fragment").agg(F.count("*").alias("found"))
    asked = cat.join(F.broadcast(keys), F.col("k").between(F.col("low"), F.col("high"))).groupBy("fragment").agg(F.count("*").alias("with_catalog"))
    out = cat.join(held, "fragment", "left").join(asked, "fragment", "left").na.fill(0)
    return out.select("fragment", F.lit(n).cast("long").alias("probes_without"), "with_catalog", "found", (F.lit(n) - F.col("found")).alias("failed_without"), (F.col("with_catalog") - F.col("found")).alias("failed_with"))


def sample_equal_share(r: DataFrame, a: Column, n: int, p: int, seed: int = 0) -> DataFrame:
    """n / p rows of each of p fragments: biased, for comparison only."""
    w = Window.partitionBy("_f").orderBy("_h")
    rows = r.select(a.alias("_a"), F.spark_partition_id().alias("_f"), F.xxhash64(F.struct("*"), F.lit(seed)).alias("_h"))
    return rows.withColumn("_n", F.row_number().over(w)).where(F.col("_n") <= n // p).select("_a")


# split vectors


def split_vector(values: list | np.ndarray, k: int) -> list:
    """k - 1 sampled quantiles: every n/k-th value in order; equal ones collapse."""
    if isinstance(values, np.ndarray):
        v = np.sort(values[values == values])
        return np.unique(v[np.minimum(len(v) - 1, len(v) * np.arange(1, k) // k)]).tolist() if len(v) and k > 1 else []
    v = sorted(x for x in values if x is not None and x == x)
    if not v or k <= 1:
        return []
    return sorted({v[min(len(v) - 1, len(v) * i // k)] for i in range(1, k)})


def quantiles_exact(r: DataFrame, a: Column, k: int) -> list:
    """By a full sort: what sampling avoids."""
    got = r.select(a.alias("_a")).where("_a IS NOT NULL").agg(*(F.expr(f"percentile_disc({i / k}) WITHIN GROUP (ORDER BY _a)") for i in range(1, k))).first() if k > 1 else []
    return sorted({x for x in got if x is not None})


def quantiles_sketch(r: DataFrame, a: Column, k: int, accuracy: int = 10_000, method: str = "approx") -> list:
    """By a mergeable summary with a bounded rank error: approx (Greenwald-Khanna) or kll."""
    if k <= 1:
        return []
    if method == "kll":
        sketch = r.select(a.cast("double").alias("_a")).where("_a IS NOT NULL").agg(F.expr("kll_sketch_agg_double(_a, 400)").alias("k"), F.count("*").alias("n"))
        got = sketch.where("n > 0").selectExpr(*(f"kll_sketch_get_quantile_double(k, {i / k}D)" for i in range(1, k))).first()
        return sorted(set(got or []))
    got = r.select(a.alias("_a")).agg(F.percentile_approx("_a", [i / k for i in range(1, k)], accuracy)).first()[0]
    return sorted(set(got or []))


def bucket_of(c: Column, splits: list) -> Column:
    """Number of splits <= c, by bisection: nested CASE of literals for short vectors, an Arrow kernel for long ones."""
    if len(splits) > 512:
        array = np.array(splits)

        @F.pandas_udf("int")
        def find(x):
            return __import__("pandas").Series(np.searchsorted(array, x.to_numpy(), "right").astype(np.int32))

        return find(c)

    def half(low: int, high: int) -> Column:
        if low == high:
            return F.lit(low)
        mid = (low + high) // 2
        return F.when(c < F.lit(splits[mid]), half(low, mid)).otherwise(half(mid + 1, high))

    return half(0, len(splits))


def bucket_python(x, splits: list) -> int:
    return bisect_right(splits, x)


# accuracy and sample sizes


def ks_halfwidth(n: int, confidence: float = 0.99) -> float:
    """Largest error of any sampled percentile, at the confidence, for every distribution."""
    c = KS_99 if confidence == 0.99 else math.sqrt(-0.5 * math.log((1 - confidence) / 2))
    return c / math.sqrt(n)


def samples_for_error(d: float) -> int:
    return math.ceil(round((KS_99 / d) ** 2, 9))


def samples_for_fit(fraction: float, k: int, reserve: float = 0.0, edges: int = 1) -> int | None:
    """Samples so that a partition of mean size 1/k fits in the fraction of R that memory holds; None if none is enough."""
    d = (fraction - 1 / k - reserve) / edges
    return samples_for_error(d) if d > 0 else None


def resident_loss(pages: float, k1: int, k2: int) -> float:
    """Pages of R that more partitions push out of memory."""
    return pages * (1 / k1 - 1 / k2)


def samples_constant_skew(n0: int, p0: int, p: int) -> int:
    return math.ceil(n0 * (p / p0) ** 2)


def samples_linear(n0: int, p0: int, p: int) -> int:
    return math.ceil(n0 * p / p0)


def samples_relative(k: int, eps: float, delta: float = 0.01) -> int:
    """Samples that keep every one of k buckets within eps of its mean: order statistics, for k far beyond KS bounds."""
    from statistics import NormalDist

    z = NormalDist().inv_cdf(1 - delta / (2 * k))
    return math.ceil(k * (z / eps) ** 2)


def split_errors(r: DataFrame, a: Column, splits: list) -> DataFrame:
    """(split, wanted, actual, error): the true percentile of each split."""
    k = len(splits) + 1
    if not splits:
        return r.sparkSession.createDataFrame([], "split double, wanted double, actual double, error double")
    sums = r.select(a.alias("_a")).where("_a IS NOT NULL").agg(F.count("*").alias("n"), *(F.sum((F.col("_a") < F.lit(x)).cast("long")).alias(f"c{i}") for i, x in enumerate(splits)))
    rows = F.explode(F.array(*(F.struct(F.lit(float(x)).alias("split"), F.lit((i + 1) / k).alias("wanted"), (F.col(f"c{i}") / F.col("n")).alias("actual")) for i, x in enumerate(splits))))
    return sums.select(rows.alias("x")).select("x.*", F.abs(F.col("x.actual") - F.col("x.wanted")).alias("error"))
