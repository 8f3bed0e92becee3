"""The experiments: each returns a DataFrame of what it measured."""

from __future__ import annotations

from pyspark.sql import DataFrame, Observation, SparkSession
from pyspark.sql import functions as F

from bandspark import metrics, sampling
from bandspark.operators.joins import default_k, grace_band_join, hybrid_band_join, parallel_band_join, sides, sortmerge_band_join, splits_for
from bandspark.plans.cost import BufferPlan, CostParams, Sizes, choose_partitions, cost_sortmerge, simulate_io
from bandspark.plans.cost import sampling_share as cost_share
from bandspark.sources.workloads import WORKLOADS

PER_PAGE = 43


def memory_sweep(spark: SparkSession, sf_dir: str, workload: str = "w01_equal", fractions: tuple[float, ...] = (0.1, 0.2, 0.3, 0.5, 0.8, 1.0)) -> DataFrame:
    """(fraction, method, k, n, seconds, sampling_share, thrash): page costs of real bucket sizes for each amount of memory."""
    w = WORKLOADS[workload]
    r, s = w.inner(spark, sf_dir), w.outer(spark, sf_dir)
    n_r, n_s = r.count(), s.count()
    kept = metrics.filter_rate(r, s, w.spec).first()["surviving"] / max(1, n_s)
    c, rows = CostParams(), []
    for f in fractions:
        z = Sizes(-(-n_r // PER_PAGE), -(-n_s // PER_PAGE), PER_PAGE, f, survive=kept)
        rows.append((f, "sortmerge", 1, 0, cost_sortmerge(z, buffers=BufferPlan()).seconds, 0.0, 0))
        for variant in ("grace", "hybrid"):
            plan = choose_partitions(z, variant)
            if plan is None:
                continue
            splits = splits_for(sides(r, s, w.spec), plan.k, plan.n)
            got = metrics.bucket_sizes(r, s, w.spec, splits).orderBy("bucket").collect()
            sim = simulate_io([x["inner_rows"] for x in got], [x["outer_rows"] * kept for x in got], PER_PAGE, z.memory, variant, c, plan.n)
            ms = sim["ms"] + plan.cost.cpu_ms
            rows.append((f, variant, plan.k, plan.n, ms / 1000, plan.n * c.io_rand / ms, int(sim["thrash"])))
    return spark.createDataFrame(rows, "fraction double, method string, k int, n int, seconds double, sampling_share double, thrash int")


def methods_timed(spark: SparkSession, sf_dir: str, workload: str, k: int = 8) -> DataFrame:
    """(method, seconds) of every partitioned method and the sort-merge join."""
    w = WORKLOADS[workload]
    r, s = w.inner(spark, sf_dir), w.outer(spark, sf_dir)
    each = {"grace": grace_band_join, "hybrid": hybrid_band_join, "sortmerge": sortmerge_band_join}
    return spark.createDataFrame([(m, metrics.timed(lambda f=f: f(r, s, w.spec, k=k))) for m, f in each.items()], "method string, seconds double")


def skew(spark: SparkSession, sf_dir: str, sites: tuple[int, ...] = (5, 10, 15, 20, 30), n: int = 3200, workload: str = "w02_twenties") -> DataFrame:
    """(sites, rows, max_rows, skew, predicted): uneven output at a constant number of samples."""
    w = WORKLOADS[workload]
    r, s = w.inner(spark, sf_dir), w.outer(spark, sf_dir)
    two, out = sides(r, s, w.spec), None
    joined = hybrid_band_join(r, s, w.spec, k=4, n=400)
    for p in sites:
        splits = splits_for(two, p, n)
        row = metrics.output_skew(joined, F.col("a"), splits).withColumn("predicted", F.lit(metrics.predicted_skew(n, p)))
        out = row if out is None else out.unionByName(row)
    return out


def _share(df: DataFrame, key: str, sites: int, most: int, n: int) -> DataFrame:
    """The first sites / most of a relation whose key is dense from 0, declustered over the sites."""
    return df.where(F.col(key) < n * sites // most).repartitionByRange(sites, key)


def _parallel(spark: SparkSession, sf_dir: str, workload: str, sites: int, most: int, n: int) -> tuple[float, int]:
    """Seconds and rows of the parallel join on so many sites, over sites / most of the relations; every stage has a task a site."""
    w = WORKLOADS[workload]
    r, s = w.inner(spark, sf_dir), w.outer(spark, sf_dir)
    r, s = (_share(x, k, sites, most, x.count()) for x, k in ((r, w.key), (s, "sk")))
    seen = Observation()
    seconds = metrics.timed(lambda: parallel_band_join(r, s, w.spec, sites, n, w.key).observe(seen, F.count("*").alias("rows")))
    return seconds, seen.get["rows"]


def scaleup(spark: SparkSession, sf_dir: str, workload: str = "w02_twenties", sites: tuple[int, ...] = (1, 2, 4, 8), n_per_site: int = 100) -> DataFrame:
    """(sites, samples, rows, seconds, ratio): relations and samples grow with the sites; the ideal ratio to the first time is 1."""
    got = {p: _parallel(spark, sf_dir, workload, p, max(sites), n_per_site * p) for p in sites}
    ratio = metrics.scaleup({p: t for p, (t, _) in got.items()})
    return spark.createDataFrame([(p, n_per_site * p, got[p][1], got[p][0], ratio[p]) for p in sites], "sites int, samples int, rows long, seconds double, ratio double")


def speedup(spark: SparkSession, sf_dir: str, workload: str = "w02_twenties", sites: tuple[int, ...] = (1, 2, 4, 8), n: int = 3200) -> DataFrame:
    """(sites, rows, seconds, speedup, ideal): the same relations and samples on more sites."""
    got = {p: _parallel(spark, sf_dir, workload, p, p, n) for p in sites}
    ratio = metrics.speedup({p: t for p, (t, _) in got.items()})
    return spark.createDataFrame([(p, got[p][1], got[p][0], ratio[p], p / min(sites)) for p in sites], "sites int, rows long, seconds double, speedup double, ideal double")


def sampling_share(spark: SparkSession, sf_dir: str, workload: str = "w01_equal", fractions: tuple[float, ...] = (0.1, 0.2, 0.3, 0.5, 1.0)) -> DataFrame:
    """(fraction, k, n, by_model, seconds, share): what sampling takes of Grace's time, by the model and as measured, for each amount of memory.

    Where the model asks for more buckets than the session has shuffle partitions, that many are measured.
    """
    w = WORKLOADS[workload]
    r, s = w.inner(spark, sf_dir), w.outer(spark, sf_dir)
    n_r, n_s = r.count(), s.count()
    rows = []
    for f in fractions:
        plan = choose_partitions(Sizes(-(-n_r // PER_PAGE), -(-n_s // PER_PAGE), PER_PAGE, f), "grace")
        k = max(1, min(plan.k, default_k(spark)))
        took = metrics.sampling_time(r, s, w.spec, k, plan.n) if plan.n else {"sampling": 0.0, "share": 0.0}
        rows.append((f, plan.k, plan.n, cost_share(plan), took["sampling"], took["share"]))
    return spark.createDataFrame(rows, "fraction double, k int, n int, by_model double, seconds double, share double")


def sites_and_messages(spark: SparkSession, sf_dir: str, sites: tuple[int, ...] = (5, 10, 15, 20, 30), workload: str = "w02_twenties") -> DataFrame:
    """(sites, rows, stay, share, expected, operators): rows of S whose site is the one that stores them, and operators that a scheduler starts."""
    w = WORKLOADS[workload]
    two, out = sides(w.inner(spark, sf_dir), w.outer(spark, sf_dir), w.spec), None
    for p in sites:
        row = metrics.short_circuit(two, splits_for(two, p, 40 * p), p).withColumns({"expected": F.lit(1 / p), "operators": F.lit(metrics.startup_operators(p))})
        out = row if out is None else out.unionByName(row)
    return out


def sampling_ablation(spark: SparkSession, sf_dir: str, sizes: tuple[int, ...] = (64, 256, 1024), k: int = 8) -> DataFrame:
    """(scheme, n, max_error, guaranteed): split errors of tuple, page, same-seed and equal-share samples of o_totalprice."""
    from bandspark.sources.tables import load

    orders = load(spark, sf_dir, "orders")
    a, n_rows = F.col("o_totalprice"), orders.count()
    out = None
    for n in sizes:
        schemes = {
            "tuples": sampling.sample_exact(orders, a, n, 1, "o_orderkey"),
            "pages": sampling.sample_pages(orders, a, max(1, n // PER_PAGE), PER_PAGE, 1),
            "same_seed": sampling.sample_parallel(orders, "o_orderkey", a, n, 0, n_rows - 1, 1),
            "equal_share": sampling.sample_equal_share(orders.repartition(4, "o_custkey"), a, n, 4, 1),
        }
        for name, df in schemes.items():
            splits = sampling.split_vector([x[0] for x in df.collect()], k)
            row = sampling.split_errors(orders, a, splits).agg(F.lit(name).alias("scheme"), F.lit(n).alias("n"), F.max("error").alias("max_error"), F.lit(sampling.ks_halfwidth(n)).alias("guaranteed"))
            out = row if out is None else out.unionByName(row)
    return out
