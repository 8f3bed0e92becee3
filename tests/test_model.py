"""Sample sizes, split accuracy and the cost model against worked values."""

import math

import numpy as np
import pytest
from pyspark.sql import functions as F

from bandspark import experiments, metrics, sampling
from bandspark.plans import cost
from bandspark.sources.tables import load
from bandspark.sources.workloads import bench_relation


def test_worked_sample_sizes():
    assert sampling.samples_for_fit(1 / 3, 4) == 382 and sampling.samples_for_fit(1 / 3, 5) == 150
    assert abs(sampling.ks_halfwidth(256) - 0.10175) < 1e-9
    assert sampling.samples_for_fit(1 / 3, 3) is None
    assert sampling.resident_loss(1000, 4, 5) == pytest.approx(50)
    assert sampling.samples_constant_skew(100, 2, 30) / 30 == 15 * 100 / 2
    assert sampling.samples_linear(100, 2, 30) == 1500
    assert sampling.ks_halfwidth(400, 0.95) == pytest.approx(1.3581 / 20, rel=1e-3)


def test_split_vector():
    assert sampling.split_vector(list(range(100)), 4) == [25, 50, 75]
    assert sampling.split_vector([5] * 50, 8) == [5] and sampling.split_vector([], 8) == [] and sampling.split_vector([1, 2], 1) == []
    for x in (list(range(100)), [5] * 50, [], [1, 2], [0.5, float("nan"), 2.5, 1.5]):
        assert sampling.split_vector(np.array(x), 4) == sampling.split_vector(x, 4)
    for splits in ([3, 7, 20], []):
        assert [sampling.bucket_python(x, splits) for x in (2, 3, 20, 99)] == [sum(s <= x for s in splits) for x in (2, 3, 20, 99)]


def test_bucket_of_both_ways(spark):
    df = spark.range(0, 2000).select((F.col("id") * 3 % 1999).alias("x"))
    for splits in ([10, 500], list(range(0, 1900, 3))):
        bad = df.select(sampling.bucket_of(F.col("x"), splits).alias("b"), F.size(F.filter(F.lit(splits), lambda v: v <= F.col("x"))).alias("w")).where("b <> w").count()
        assert bad == 0


def test_splits_keep_the_guaranteed_distance(spark, small):
    r = load(spark, small, "customer")
    got = metrics.coverage(r, F.col("c_acctbal"), 6, 60, range(12)).collect()
    assert all(x.within for x in got)
    exact = sampling.quantiles_exact(r, F.col("c_acctbal"), 5)
    assert sampling.split_errors(r, F.col("c_acctbal"), exact).agg(F.max("error")).first()[0] < 0.01
    sketch = sampling.quantiles_sketch(r, F.col("c_acctbal"), 5)
    assert sampling.split_errors(r, F.col("c_acctbal"), sketch).agg(F.max("error")).first()[0] < 0.02


def test_pages_and_fragments(spark, tmp_path):
    rows = bench_relation(spark, 2000, 3)
    assert rows.count() == 2000 and rows.agg(F.max("a"), F.max(F.length("payload"))).first()[:] == (5997, 172)
    shuffled, clustered = str(tmp_path / "s"), str(tmp_path / "c")
    rows.coalesce(1).write.parquet(shuffled)
    rows.coalesce(1).sortWithinPartitions("a").write.parquet(clustered)
    s, c = spark.read.parquet(shuffled), spark.read.parquet(clustered)
    assert sampling.sample_pages(s, F.col("a"), 5, 40).count() == 200
    effect = [sampling.page_design_effect(x, F.col("a"), 40).first()["design_effect"] for x in (s, c)]
    assert effect[0] < 2 < 20 < effect[1]
    cat = sampling.failed_probes(rows.repartitionByRange(4, "id"), "id", 100, 0, 1999).collect()
    assert sum(x.found for x in cat) == 100 and sum(x.failed_without for x in cat) == 300 and sum(x.failed_with for x in cat) == 0


def test_bernoulli_is_stable(spark):
    df = spark.range(10_000).select(F.col("id").alias("a"))
    one = sorted(x[0] for x in sampling.sample_bernoulli(df, F.col("a"), 0.05, 3).collect())
    assert one == sorted(x[0] for x in sampling.sample_bernoulli(df.repartition(7), F.col("a"), 0.05, 3).collect()) and 400 < len(one) < 600


TABLE = {0.1: (62.0, 51.3, 57.1, (50, 415), 466.2, (22, 16840)), 0.2: (60.9, 50.2, 48.5, (100, 74), 50.3, (19, 214)), 0.3: (60.3, 49.6, 47.4, (150, 31), 45.0, (7, 126)), 0.5: (59.5, 48.8, 46.8, (250, 11), 37.8, (3, 101)), 0.8: (58.8, 48.0, 46.6, (400, 5), 30.2, (2, 30)), 1.0: (58.4, 47.7, 47.0, (1, 0), 12.0, (1, 0))}


@pytest.mark.parametrize("f", TABLE)
def test_model_values(f):
    printed, corrected, grace, grace_kn, hybrid, hybrid_kn = TABLE[f]
    z = cost.Sizes(500, 500, 40, f)
    assert round(cost.cost_sortmerge(z, form="printed").seconds, 1) == printed and round(cost.cost_sortmerge(z).seconds, 1) == corrected
    g = cost.choose_partitions(z, "grace", resolvable=False)
    h = cost.choose_partitions(z, "hybrid")
    assert (round(g.cost.seconds, 1), g.k, g.n) == (grace, *grace_kn)
    assert (round(h.cost.seconds, 1), h.k, h.n) == (hybrid, *hybrid_kn)


def test_who_wins():
    assert cost.choose_algorithm(cost.Sizes(500, 500, 40, 0.1)).method == "sortmerge"
    assert cost.choose_algorithm(cost.Sizes(500, 500, 40, 0.5)).method == "hybrid"
    assert cost.choose_algorithm(cost.Sizes(233, 2326, 43, 0.3)).method == "hybrid"
    shares = [cost.sampling_share(cost.choose_partitions(cost.Sizes(466, 466, 43, f), "grace")) for f in (0.1, 0.2, 0.3, 0.5, 1.0)]
    assert shares == sorted(shares, reverse=True) and shares[-1] == 0
    plan = cost.choose_partitions(cost.Sizes(466, 466, 43, 0.1), "grace")
    assert cost.sampling_share(plan, per_page=43) < cost.sampling_share(plan) / 10
    assert cost.sort_passes(100, 100) == 1 and cost.sort_passes(1000, 100) == 2 and cost.sort_passes(10**6, 10) > 3
    assert cost.cost_nested_loop(cost.Sizes(500, 500)).seconds > 5 * cost.cost_grace(cost.Sizes(500, 500), 1, 0).seconds
    assert cost.cost_dual_sorted(cost.Sizes(500, 500), 4, 100).total_ms > cost.cost_grace(cost.Sizes(500, 500), 4, 100).total_ms
    z = cost.Sizes(500, 500, 40, 0.5)
    assert cost.cost_hybrid(z, 4, 100).io_ms < cost.cost_grace(z, 4, 100).io_ms and cost.cost_hybrid(z, 4, 100, form="printed") != cost.cost_hybrid(z, 4, 100)


def test_simulator_and_skew():
    even = cost.simulate_io([430] * 4, [430] * 4, 43, 12)
    odd = cost.simulate_io([860, 430, 215, 215], [430] * 4, 43, 12)
    assert even["thrash"] == 0 < odd["thrash"] and even["ms"] < odd["ms"]
    assert cost.simulate_io([430] * 4, [430] * 4, 43, 12, "hybrid")["written"] == 60
    assert 3 < metrics.predicted_skew(3200, 30) / metrics.predicted_skew(3200, 5) < 4
    assert metrics.speedup({5: 349.2, 30: 75.9})[30] == pytest.approx(4.6, abs=0.01)
    assert math.isclose(metrics.scaleup({1: 10.0, 2: 11.0})[2], 1.1)
    assert cost.SparkCost().seconds(1e12, 1e12, 1e9, 1000) > cost.SparkCost().seconds(1e12, 1e11, 1e9, 1000)


def test_buffers_and_more_passes():
    b = cost.BufferPlan()
    assert b.first_partition(100, 10) == 91 and b.most_partitions(100, True) == 100 and b.most_partitions(100, False) == 100 and b.most_runs(102) == 100
    plenty, scarce = cost.Sizes(233, 2326, 43, 0.5), cost.Sizes(233, 2326, 43, 0.04)
    assert cost.extra_merges(plenty, b) == (0, 0) and sum(cost.extra_merges(scarce, b)) > 0
    assert cost.cost_sortmerge(plenty, buffers=b) == cost.cost_sortmerge(plenty) or cost.cost_sortmerge(plenty, buffers=b).total_ms == cost.cost_sortmerge(plenty).total_ms
    assert cost.cost_sortmerge(scarce, buffers=b).io_ms > cost.cost_sortmerge(scarce).io_ms
    assert cost.extra_merges(cost.Sizes(233, 2326, 43, 0.2), cost.BufferPlan(per_run=2, reserved=10))[1] >= 1
    with_answer = cost.cost_grace(cost.Sizes(500, 500, 40, 0.5, result_rows=20_000), 3, 101, include_answer=True)
    assert with_answer.io_terms["answer"] == 5000 and with_answer.cpu_terms["answer"] == 200
    assert cost.cost_grace(cost.Sizes(500, 500, 40, 0.5, survive=0.2), 3, 101).io_ms < cost.cost_grace(cost.Sizes(500, 500, 40, 0.5), 3, 101).io_ms
    assert cost.choose_partitions(cost.Sizes(500, 500, 40, 1 / 600), "grace") is None
    m = lambda name, **o: cost.SparkCost().method(name, 1e11, 1e13, 188, 1000, **o)
    assert m("resident") < m("hybrid", k=3) < m("grace", k=3) < m("sortmerge") and m("grace", survive=0.2) < m("grace")


def test_sample_sizes_do_not_grow_with_the_relation():
    for pages in (100, 10_000, 10**7):
        plans = [cost.choose_partitions(cost.Sizes(pages, pages, 40, f), "hybrid") for f in (0.5, 0.8)]
        assert [p.n for p in plans] == [p.n for p in (cost.choose_partitions(cost.Sizes(10**7, 10**7, 40, f), "hybrid") for f in (0.5, 0.8))] or pages == 100
    shares = [cost.sampling_share(cost.choose_partitions(cost.Sizes(p, p, 40, 0.5), "hybrid")) for p in (100, 1000, 10_000)]
    assert shares == sorted(shares, reverse=True)
    assert sampling.samples_relative(1000, 0.5) > 1000 * 4 and sampling.samples_relative(2000, 0.5) < 2.2 * sampling.samples_relative(1000, 0.5)


def test_kll_sketch(spark, small):
    r = load(spark, small, "customer")
    splits = sampling.quantiles_sketch(r, F.col("c_acctbal"), 5, method="kll")
    assert len(splits) == 4 and sampling.split_errors(r, F.col("c_acctbal"), splits).agg(F.max("error")).first()[0] < 0.05


def test_exact_samples_by_threshold(spark):
    df = spark.range(5000).select((F.col("id") * 7).alias("a"))
    got = sorted(x[0] for x in sampling.sample_exact(df, F.col("a"), 60, 3).collect())
    want = df.select("a", F.xxhash64(F.struct("a"), F.lit(3)).alias("h")).orderBy("h").limit(60).collect()
    assert got == sorted(x.a for x in want) and len(sampling.sample_exact(df, F.col("a"), 9000).collect()) == 5000
    w = sampling.sample_equal_share(df.repartition(4), F.col("a"), 40, 4)
    assert w.count() == 40


def test_sites(spark, small, tmp_path):
    up = experiments.speedup(spark, small, sites=(1, 2), n=200).collect()
    assert [(x.sites, x.rows, x.ideal) for x in up] == [(1, 300, 1.0), (2, 300, 2.0)] and up[0].speedup == 1.0
    out = experiments.scaleup(spark, small, sites=(1, 2), n_per_site=50).collect()
    assert [(x.sites, x.samples) for x in out] == [(1, 50), (2, 100)] and abs(out[0].rows * 2 - out[1].rows) <= 4 and out[0].ratio == 1.0
    kept = experiments.sites_and_messages(spark, small, (2, 5)).collect()
    assert all(abs(x.share - x.expected) < 0.1 for x in kept) and [x.operators for x in kept] == [10, 25]
    share = experiments.sampling_share(spark, small, fractions=(0.2, 0.5, 1.0)).collect()
    assert [x.by_model for x in share] == sorted((x.by_model for x in share), reverse=True) and share[-1].seconds == 0.0
    log = tmp_path / "events"
    log.write_text("".join(
        f'{{"Event":"SparkListenerTaskEnd","Stage ID":{k % 2},"Task Info":{{"Launch Time":100,"Finish Time":{200 + k}}},"Task Metrics":{{"Memory Bytes Spilled":1,"Disk Bytes Spilled":2,"Peak Execution Memory":{k},"Input Metrics":{{"Records Read":10}},"Shuffle Read Metrics":{{"Remote Bytes Read":3,"Local Bytes Read":4}},"Shuffle Write Metrics":{{"Shuffle Bytes Written":5}}}}}}\n'
        for k in range(6)
    ) + '{"Event":"SparkListenerJobStart"}\n')
    got = metrics.stage_measures(spark, str(log)).orderBy("stage").collect()
    assert [tuple(x) for x in got] == [(0, 3, 30, 21, 15, 9, 4, 102.0, 104), (1, 3, 30, 21, 15, 9, 5, 103.0, 105)]


def test_sweeps_of_the_other_cases(spark):
    small = "/root/testdata/sf0.01"  # the smallest tables hold only four pages
    for workload in ("w02_twenties", "w03_rangefilter"):
        by = {(r.fraction, r.method): r for r in experiments.memory_sweep(spark, small, workload, (0.2, 0.5, 0.8)).collect()}
        assert by[0.8, "hybrid"].seconds < by[0.8, "grace"].seconds and by[0.8, "hybrid"].seconds < by[0.8, "sortmerge"].seconds
        assert by[0.2, "sortmerge"].seconds >= by[0.8, "sortmerge"].seconds


def test_memory_sweep_shape(spark, small):
    rows = experiments.memory_sweep(spark, small, "w03_rangefilter", (0.5, 1.0)).collect()
    by = {(r.fraction, r.method): r for r in rows}
    assert by[1.0, "hybrid"].seconds < min(by[0.5, "hybrid"].seconds, by[1.0, "grace"].seconds, by[1.0, "sortmerge"].seconds)
    assert by[1.0, "hybrid"].sampling_share == 0
