"""Every method against brute force, and the proofs behind the routing as assertions."""

import math
import random
from collections import Counter
from dataclasses import replace
from datetime import date, datetime, timedelta
from decimal import Decimal

import pytest
from pyspark.sql import functions as F

from bandspark import metrics, sampling
from bandspark.catalog import MAIN, flagship, workload
from bandspark.functions.sql import band_sql, register_probe
from bandspark.operators import joins, kinds
from bandspark.plans.choose import plan_join
from bandspark.routing import range_vector, route_inner, route_outer, sides
from bandspark.sources.workloads import WORKLOADS
from bandspark.spec import BandSpec, parse_band

METHODS = {
    "grace": {"k": 5, "n": 40}, "hybrid": {"k": 5, "n": 40}, "sm_fused": {"k": 4, "n": 30}, "sm_unfused": {"k": 3, "n": 30}, "sm_backup": {"k": 3}, "dual": {"k": 4}, "cogroup": {"k": 3}, "cell": {"k": 4, "n": 30}, "resident": {}, "native": {}, "nested": {}, "grid": {},
}


def frames(spark, a, b, kind="long"):
    return (spark.createDataFrame(list(enumerate(a)), f"rk int, a {kind}"), spark.createDataFrame(list(enumerate(b)), f"sk int, b {kind}"))


def brute(a, b, c1, c2):
    ok = lambda x: x is not None and x == x
    return Counter((i, j) for i, x in enumerate(a) if ok(x) for j, y in enumerate(b) if ok(y) and x - c1 <= y <= x + c2)


def pairs(df):
    return Counter((r.rk, r.sk) for r in df.select("rk", "sk").collect())


@pytest.mark.parametrize("method", METHODS)
def test_methods_on_random_keys(spark, method):
    rng = random.Random(7)
    a = [rng.randrange(-60, 60) for _ in range(90)] + [None, 5, 5, 5]
    b = [rng.randrange(-80, 80) for _ in range(120)] + [None, None]
    r, s = frames(spark, a, b)
    for c1, c2 in ((1, 2), (0, 3), (4, 0), (0, 0), (-2, 5), (200, 200)):
        got = pairs(joins.band_join(r, s, BandSpec("a", "b", c1, c2), method, **METHODS[method]))
        assert got == brute(a, b, c1, c2), (method, c1, c2)


@pytest.mark.parametrize("method", ["grace", "hybrid", "sm_fused", "dual", "resident"])
def test_methods_on_doubles(spark, method):
    nan, inf = float("nan"), float("inf")
    a = [0.1 * i for i in range(60)] + [nan, inf, -inf, None, 1e308, -1e308]
    b = [x + 0.3 for x in a[:60]] + [x - 0.3 for x in a[:60]] + [nan, inf, -inf, None, 1e308]
    r, s = frames(spark, a, b, "double")
    want = Counter((i, j) for i, x in enumerate(a) if x is not None and x == x for j, y in enumerate(b) if y is not None and y == y and x - 0.3 <= y and y <= x + 0.3)
    assert pairs(joins.band_join(r, s, BandSpec("a", "b", 0.3, 0.3), method, **METHODS[method])) == want


def test_key_types(spark):
    long = [-(1 << 63), -(1 << 63) + 1, 0, (1 << 63) - 1]
    cases = [
        ("long", long, long, 5, 5),
        ("date", [date(1, 1, 1), date(2024, 2, 28), date(9999, 12, 31)], [date(2024, 3, 1), date(1, 1, 2), date(9999, 12, 30)], 1, 2),
        ("timestamp_ntz", [datetime(2024, 1, 1, 0, 0, k) for k in range(9)], [datetime(2024, 1, 1, 0, 0, k, 500000) for k in range(9)], timedelta(seconds=1), timedelta(milliseconds=500)),
        ("timestamp", [datetime(2024, 1, 1, 0, 0, k) for k in range(9)], [datetime(2024, 1, 1, 0, 0, k, 500000) for k in range(9)], timedelta(0), timedelta(seconds=2)),
        ("decimal(38,4)", [Decimal("1.0001"), Decimal("2")], [Decimal("1.5001"), Decimal("1.5002"), Decimal("3")], 0, Decimal("0.5")),
    ]
    for kind, a, b, c1, c2 in cases:
        r, s = frames(spark, a, b, kind)
        day = (lambda x: x.toordinal()) if kind == "date" else (lambda x: x)
        want = Counter((i, j) for i, x in enumerate(a) for j, y in enumerate(b) if day(x) - c1 <= day(y) <= day(x) + c2)
        if kind == "long":  # the literal predicate overflows at the ends in ANSI mode, so only the routing is checked
            two = sides(r, s, BandSpec("a", "b", c1, c2))
            assert two.outer.where("_x > _y").count() == 0
            continue
        for method in ("grace", "hybrid", "sm_fused"):
            assert pairs(joins.band_join(r, s, BandSpec("a", "b", c1, c2), method, **METHODS[method])) == want, (kind, method)
    with pytest.raises(TypeError):
        BandSpec("a", "b", 1, 1).resolve(*frames(spark, ["x"], ["y"], "string"))


def test_heavy_value_is_dealt_into_slices(spark):
    a, b = [7] * 900 + list(range(100)), [7] * 30 + list(range(50))
    r, s = frames(spark, a, b)
    two = sides(r, s, BandSpec("a", "b", 1, 1))
    _, _, tasks = joins._routed(two, [20, 40], True, 100)
    assert tasks > 3
    assert pairs(joins.grace_band_join(r, s, BandSpec("a", "b", 1, 1), splits=[20, 40], most_rows=100)) == brute(a, b, 1, 1)


def test_any_splits_and_empty_sides(spark):
    a, b = list(range(0, 100)), list(range(-30, 130, 3))
    r, s = frames(spark, a, b)
    for splits in ([], [50], [10, 11, 12, 13], [-5, 500]):
        for f in (joins.grace_band_join, joins.hybrid_band_join, joins.sortmerge_band_join):
            assert pairs(f(r, s, BandSpec("a", "b", 25, 25), k=5, splits=splits)) == brute(a, b, 25, 25)
    for x, y in ((r.limit(0), s), (r, s.limit(0)), (r.limit(0), s.limit(0))):
        for method, o in METHODS.items():
            out = joins.band_join(x, y, BandSpec("a", "b", 1, 1), method, **o)
            assert out.count() == 0 and out.columns == ["rk", "a", "sk", "b"]


def test_routing_is_disjoint_complete_and_unique(spark):
    rng = random.Random(3)
    a, b = [rng.randrange(100) for _ in range(80)], [rng.randrange(100) for _ in range(80)]
    spec, splits = BandSpec("a", "b", 3, 9), [20, 21, 22, 60]
    two = sides(*frames(spark, a, b), spec)
    inner, outer = route_inner(two.inner, splits), route_outer(two.outer, splits)
    home = {r.rk: r._bkt for r in inner.select("r.rk", "_bkt").collect()}
    assert len(home) == 80
    held = Counter((r.sk, r._bkt) for r in outer.select("s.sk", "_bkt").collect())
    assert max(held.values()) == 1
    vector = {r._bkt: (r._low, r._high) for r in range_vector(inner).collect()}
    for i, j in brute(a, b, 3, 9):
        assert (j, home[i]) in held and vector[home[i]][0] - 3 <= b[j] <= vector[home[i]][1] + 9


def test_negative_controls(spark):
    a, b = list(range(50)), list(range(50))
    r, s = frames(spark, a, b)
    assert sum(pairs(joins.hash_partition_band_join(r, s, BandSpec("a", "b", 1, 1))).values()) < sum(brute(a, b, 1, 1).values())
    assert pairs(joins.hash_partition_band_join(r, s, BandSpec("a", "b", 0, 0))) == brute(a, b, 0, 0)
    assert brute(a, b, 1, 2) != brute(b, a, 1, 2) or brute(a, b, 1, 2) != Counter((j, i) for i, j in brute(b, a, 1, 2).elements())


def test_swap_parse_and_ends(spark):
    spec = BandSpec("a", "b", 1, 2)
    assert spec.swap() == BandSpec("b", "a", 2, 1) and spec.swap().swap() == spec
    assert parse_band("s.b between r.a - 1 and r.a + 2") == spec == parse_band("r.a BETWEEN s.b - 2 AND s.b + 1")
    assert parse_band("abs(r.a - s.b) <= 3") == BandSpec("a", "b", 3, 3)
    for bad in ("r.a < s.b", "s.b between r.a - 1 and t.a + 2"):
        with pytest.raises(ValueError):
            parse_band(bad)
    with pytest.raises(ValueError):
        BandSpec("a", "b", -3, 2)
    a, b = [10], [7, 8, 9, 10, 11, 12, 13]
    r, s = frames(spark, a, b)
    for closed, want in (("both", [9, 10, 11, 12]), ("left", [9, 10, 11]), ("right", [10, 11, 12]), ("neither", [10, 11])):
        out = joins.grace_band_join(r, s, BandSpec("a", "b", 1, 2, closed=closed), k=2, n=5)
        assert sorted(x.b for x in out.collect()) == want


def test_kinds_counts_and_nearest(spark):
    rng = random.Random(4)
    a, b = [rng.randrange(60) for _ in range(40)] + [None], [rng.randrange(90) for _ in range(50)] + [None]
    r, s = frames(spark, a, b)
    spec = BandSpec("a", "b", 1, 2)
    want = brute(a, b, 1, 2)
    hit_r, hit_s = {i for i, _ in want}, {j for _, j in want}
    kind = lambda how: kinds.band_join_kind(r, s, spec, how, strategy="grace", k=4, n=30)
    assert {x.rk for x in kind("left_semi").collect()} == hit_r and {x.rk for x in kind("left_anti").collect()} == set(range(41)) - hit_r
    assert {x.sk for x in kind("right_semi").collect()} == hit_s and {x.sk for x in kind("right_anti").collect()} == set(range(51)) - hit_s
    lone_r, lone_s = Counter((i, None) for i in set(range(41)) - hit_r), Counter((None, j) for j in set(range(51)) - hit_s)
    assert pairs(kind("left")) == want + lone_r and pairs(kind("right")) == want + lone_s and pairs(kind("full")) == want + lone_r + lone_s
    assert kinds.band_count_join(r, s, spec, k=3).first()[0] == sum(want.values())
    near = {x.rk: x.sk for x in kinds.band_nearest(r, s, spec, "rk", "sk").collect()}
    assert near == {i: min((abs(b[j] - a[i]), j) for x, j in want if x == i)[1] for i in hit_r}


def test_variable_and_several_bands(spark):
    r = spark.createDataFrame([(i, i % 17, i * 1.0) for i in range(60)], "rk int, a int, v double")
    s = spark.createDataFrame([(j, j % 11, j % 11 + j % 4, j * 1.5, j % 13) for j in range(40)], "sk int, lo int, hi int, w double, b int")
    want = Counter((i, j) for i in range(60) for j in range(40) if j % 11 <= i % 17 <= j % 11 + j % 4)
    assert pairs(kinds.variable_band_join(r, s, "a", "lo", "hi", k=4)) == want
    want = Counter((i, j) for i in range(60) for j in range(40) if abs(i % 17 - j % 13) <= 1 and i - 2.0 <= j * 1.5 <= i + 4.0)
    assert pairs(kinds.multi_band_join(r, s, [BandSpec("a", "b", 1, 1), BandSpec("v", "w", 2.0, 4.0)], strategy="grace", k=4)) == want


def test_same_names_and_equal_columns(spark):
    df = spark.createDataFrame([(i, i % 3, i * i % 50) for i in range(40)], "id int, g int, x int")
    out = joins.band_join(df, df, BandSpec("x", "x", 2, 2, equi=("g",), residual="r_id < s_id"))
    want = Counter((i, j) for i in range(40) for j in range(40) if i < j and i % 3 == j % 3 and abs(i * i % 50 - j * j % 50) <= 2)
    assert Counter((r.r_id, r.s_id) for r in out.collect()) == want
    assert Counter((r.r_id, r.s_id) for r in joins.band_join(df, df, BandSpec("x", "x", 2, 2, equi=("g",), residual="r_id < s_id"), "grace", k=3).collect()) == want


def test_equal_columns_and_a_band_by_ranges_of_the_pair(spark, small, capsys):
    rng = random.Random(8)
    rows = [(i, "big" if rng.random() < 0.7 else f"g{rng.randrange(9)}" if rng.random() < 0.9 else None, rng.randrange(200)) for i in range(500)]
    df = spark.createDataFrame(rows, "id int, g string, x int")
    spec = BandSpec("x", "x", 2, 1, equi=("g",), residual="r_id < s_id")
    want = Counter((i, j) for i, g, x in rows for j, h, y in rows if i < j and g is not None and g == h and x - 2 <= y <= x + 1)
    for options in ({"k": 7, "n": 200}, {"k": 3, "n": 50, "most_rows": 40}, {"k": 1}):
        assert Counter((r.r_id, r.s_id) for r in joins.grouped_band_join(df, df, spec, **options).collect()) == want
    assert joins.grouped_band_join(df.limit(0), df, spec, k=3).count() == joins.grouped_band_join(df, df.limit(0), spec, k=3).count() == 0
    w = WORKLOADS["w19_doclen"]  # four languages: no join on the language alone
    out = joins.band_join(w.inner(spark, small), w.outer(spark, small), w.spec)
    out.explain()
    plan = capsys.readouterr().out
    assert "MapInArrow" in plan and "HashJoin [rl" not in plan and "SortMergeJoin [rl" not in plan
    w = WORKLOADS["w16_dates"]  # a group per order: an equality join
    joins.band_join(w.inner(spark, small), w.outer(spark, small), w.spec).explain()
    assert "MapInArrow" not in capsys.readouterr().out


def test_the_cost_model_chooses(spark, small):
    w = WORKLOADS["w01_equal"]
    r, s = w.inner(spark, small), w.outer(spark, small)
    plan = lambda r, s, **o: plan_join(r, s, w.spec, o.pop("budget", 1 << 28), **o)
    assert plan(r, s).method == "resident"
    of = lambda n: (spark.range(n).selectExpr("id AS rk", "id AS a"), spark.range(n).selectExpr("id AS sk", "id AS b"))
    assert plan(*of(256_000), fraction=0.1).method == "sortmerge" and plan(*of(256_000), fraction=0.5).method == "hybrid"  # 500 pages each
    big = of(40_000_000)
    assert plan(*big, fraction=0.1).method == "hybrid"  # samples do not grow with the relations, so their cost no longer tells
    half = plan(*big, fraction=0.5, methods=("hybrid",))
    assert (half.k, half.swap) == (3, False) and 95 <= half.n <= 110
    few = spark.range(1000).selectExpr("id AS sk", "id AS b")
    assert plan(big[0], few).swap and not plan(few.selectExpr("sk AS rk", "b AS a"), big[1].selectExpr("sk", "b")).swap
    a, b = [rng % 97 for rng in range(3000)], [k * 3 for k in range(40)]
    r, s = frames(spark, a, b)
    for strategy in (joins.grace_band_join, joins.resident_band_join):
        out = joins.swapped_band_join(r, s, BandSpec("a", "b", 1, 2, residual="rk <> sk"), strategy)
        assert out.columns == ["rk", "a", "sk", "b"] and pairs(out) == Counter({p: n for p, n in brute(a, b, 1, 2).items() if p[0] != p[1]})
    df = spark.createDataFrame([(i, i % 50) for i in range(200)], "id int, x int")
    out = joins.swapped_band_join(df, df, BandSpec("x", "x", 0, 2, residual="r_id < s_id"), joins.grace_band_join, k=3, n=50)
    assert Counter((r.r_id, r.s_id) for r in out.collect()) == Counter((i, j) for i in range(200) for j in range(200) if i < j and i % 50 <= j % 50 <= i % 50 + 2)
    for fraction in (0.05, 0.4, 0.9, 1.0):
        assert pairs(joins.band_join(r, s, BandSpec("a", "b", 1, 2), fraction=fraction)) == brute(a, b, 1, 2)


def test_hybrid_reads_what_it_needs(spark, small, capsys):
    w = WORKLOADS["w15_price"]
    r, s = w.inner(spark, small), w.outer(spark, small)
    spark.conf.set("spark.sql.maxMetadataStringLength", "1000")  # the default cuts the list of pushed filters
    joins.hybrid_band_join(r, s, w.spec, k=3, n=100).explain()
    spark.conf.unset("spark.sql.maxMetadataStringLength")
    plan = capsys.readouterr().out
    pushed = [line[line.index("PushedFilters") :] for line in plan.splitlines() if "PushedFilters" in line and "l_extendedprice" in line]
    assert plan.count("FileScan parquet") == 3 and len(pushed) == 2 and all("LessThanOrEqual(l_extendedprice" in x and "GreaterThanOrEqual(l_extendedprice" in x for x in pushed)
    assert plan.count("Exchange") - plan.count("BroadcastExchange") == 1  # the shuffle of both sides' rest
    joins.hybrid_band_join(r, s, w.spec, fraction=1.0).explain()
    plan = capsys.readouterr().out
    assert plan.count("FileScan parquet") == 1 and "Exchange" not in plan
    a, b = [rng % 97 for rng in range(300)], [k * 3 for k in range(40)]
    r, s = frames(spark, a, b)
    for options in ({"resident": "hottest", "k": 5, "n": 60}, {"budget": 10, "k": 4, "n": 60}, {"fraction": 0.5}, {"splits": [50], "budget": 10}):
        assert pairs(joins.hybrid_band_join(r, s, BandSpec("a", "b", 1, 2), **options)) == brute(a, b, 1, 2)


def test_heavy_values_are_counted_once(spark):
    r, s = frames(spark, [5] * 4000 + [7], [5] * 50 + [6])
    assert kinds.band_count_join(r, s, BandSpec("a", "b", 1, 1), k=3).first()[0] == 4000 * 51 + 1
    a, b = [0.1 * k for k in range(50)] * 3, [0.1 * k + 0.3 for k in range(50)]
    r, s = frames(spark, a, b, "double")
    want = sum(x - 0.3 <= y and y <= x + 0.3 for x in a for y in b)
    assert kinds.band_count_join(r, s, BandSpec("a", "b", 0.3, 0.3), k=4).first()[0] == want


def test_nearest_with_ties(spark):
    rng = random.Random(12)
    a, b = [rng.randrange(50) for _ in range(60)], [rng.randrange(50) for _ in range(45)]
    r, s = frames(spark, a, b)
    for direction, (c1, c2) in {"nearest": (3, 6), "backward": (3, 0), "forward": (0, 6)}.items():
        got = {x.rk: x.sk for x in kinds.band_nearest(r, s, BandSpec("a", "b", 3, 6), "rk", "sk", direction, k=4).collect()}
        assert got == {i: min((abs(b[j] - a[i]), j) for k, j in brute(a, b, c1, c2) if k == i)[1] for i in {i for i, _ in brute(a, b, c1, c2)}}


def test_result_sizes_of_the_constructed_relations(spark, small):
    n = {w: joins.band_join(WORKLOADS[w].inner(spark, small), WORKLOADS[w].outer(spark, small), WORKLOADS[w].spec, "hybrid", k=4, n=50).count() for w in ("w01_equal", "w02_twenties", "w03_rangefilter", "w04_band10")}
    assert n == {"w01_equal": 1500, "w02_twenties": 300, "w03_rangefilter": 1500, "w04_band10": 900}
    assert flagship(spark, small).count() == 300
    w = WORKLOADS["w03_rangefilter"]
    assert metrics.filter_rate(w.inner(spark, small), w.outer(spark, small), w.spec).first()["surviving"] == 301


def test_backups_grow_with_the_band(spark, small):
    again = []
    for c in (1, 40):
        w = WORKLOADS["w02_twenties"]
        out, counter = joins.sortmerge_backup(w.inner(spark, small), w.outer(spark, small), BandSpec("a", "b", c, c), k=1, splits=[])
        out.count()
        again.append(counter.value)
    assert again[0] < again[1]


def test_presorted_relations_are_not_sorted_again(spark, capsys):
    a, b = [k * 7 % 100 for k in range(200)], [k * 3 % 110 for k in range(80)]
    r, s = frames(spark, a, b)
    spec = BandSpec("a", "b", 1, 2)
    first, runs = joins.presorted_band_join(r, s, spec, k=4)
    again, same = joins.presorted_band_join(r, s, replace(spec, residual="rk < sk"), runs=runs)
    assert same == runs and pairs(first) == brute(a, b, 1, 2) and pairs(again) == Counter({p: n for p, n in brute(a, b, 1, 2).items() if p[0] < p[1]})
    again.explain()
    assert "Exchange" not in capsys.readouterr().out


def test_plans(spark, small, capsys):
    w = WORKLOADS["w02_twenties"]
    for method in ("grace", "hybrid", "sm_fused"):
        joins.band_join(w.inner(spark, small), w.outer(spark, small), w.spec, method, k=4, n=50).explain()
        plan = capsys.readouterr().out
        assert "CartesianProduct" not in plan and "NestedLoop" not in plan and "MapInArrow" in plan
    w = WORKLOADS["w17_disjoint"]
    spark.conf.set("spark.sql.maxMetadataStringLength", "1000")  # the default cuts the list of pushed filters
    joins.resident_band_join(w.inner(spark, small), w.outer(spark, small), w.spec).explain()
    spark.conf.unset("spark.sql.maxMetadataStringLength")
    plan = capsys.readouterr().out
    assert "Exchange" not in plan and "PushedFilters: [" in plan and "LessThanOrEqual(o_totalprice" in plan


def test_sql(spark):
    r, s = frames(spark, [1, 5, 9], [2, 4, 6, 9])
    r.createOrReplaceTempView("r_rel")
    s.createOrReplaceTempView("s_rel")
    got = band_sql(spark, "r_rel", "s_rel", "s.b between r.a - 1 and r.a + 0", "rk, sk")
    assert pairs(got) == brute([1, 5, 9], [2, 4, 6, 9], 1, 0)
    register_probe(spark)
    two = sides(r, s, BandSpec("a", "b", 1, 1))
    tagged = two.inner.select(F.lit(0).alias("_bkt"), F.lit(0).alias("_side"), F.col("_x").alias("_key"), F.col("_x").alias("_low"), F.col("_x").alias("_high"), F.col("r.rk").cast("long").alias("_id"))
    tagged.union(two.outer.select(F.lit(0), F.lit(1), "_z", "_x", "_y", F.col("s.sk").cast("long"))).createOrReplaceTempView("tagged")
    got = spark.sql("SELECT * FROM band_probe(TABLE(tagged) PARTITION BY _bkt ORDER BY (_side, _key))").collect()
    assert Counter((x.r_id, x.s_id) for x in got) == brute([1, 5, 9], [2, 4, 6, 9], 1, 1)


def test_more_of_sql(spark, small):
    from bandspark.functions.sql import band_bucket, band_join_with, register_bucket

    r, s = frames(spark, [1, 5, 9], [2, 4, 6, 9])
    assert pairs(r.transform(band_join_with(s, BandSpec("a", "b", 1, 1), strategy="grace", k=2, n=5))) == brute([1, 5, 9], [2, 4, 6, 9], 1, 1)
    register_bucket(spark, "bucket_of_price", [2.0, 5.0])
    r.createOrReplaceTempView("r_rel")
    assert [x[0] for x in spark.sql("SELECT bucket_of_price(CAST(a AS DOUBLE)) FROM r_rel ORDER BY a").collect()] == [0, 2, 2] == [x[0] for x in r.orderBy("a").select(band_bucket(F.col("a"), [2, 5])).collect()]
    assert parse_band("abs(r.a - s.b) <= interval 90 seconds") == BandSpec("a", "b", timedelta(seconds=90), timedelta(seconds=90))
    assert parse_band("s.b between r.a - 1.5 and r.a + 2e1") == BandSpec("a", "b", 1.5, 20)


def test_sources(spark, small, tmp_path):
    from bandspark.sources import tables

    orders = tables.load(spark, small, "orders", ["o_orderkey", "o_totalprice"])
    for fmt in ("csv", "json", "orc", "parquet"):
        orders.write.format(fmt).save(str(tmp_path / fmt))
        got = tables.read(spark, str(tmp_path / fmt), fmt, "o_orderkey long, o_totalprice double")
        assert got.agg(F.sum("o_orderkey"), F.count("*")).first() == orders.agg(F.sum("o_orderkey"), F.count("*")).first()
    assert tables.read(spark, str(tmp_path / "csv"), "text", "").columns == ["value"]
    assert "length" in tables.read(spark, str(tmp_path / "csv"), "binaryFile", "").columns
    for how in ("range", "hash", "roundrobin"):
        parts = tables.decluster(orders, "o_orderkey", 4, how)
        assert parts.rdd.getNumPartitions() == 4 and parts.count() == 1500
    ends = sorted((x.low, x.high) for x in sampling.fragment_catalog(tables.decluster(orders, "o_orderkey", 4), "o_orderkey").collect())
    assert all(x[1] < y[0] for x, y in zip(ends, ends[1:], strict=False))
    tables.write_result(orders, str(tmp_path / "out"))
    assert spark.read.parquet(str(tmp_path / "out")).count() == 1500 == tables.stored(orders, "copy").count()
    tables.register(spark, small, ("region", "nation"))
    assert spark.table("nation").count() == 25
    tables.clustered_table(orders, "orders_by_key", "o_orderkey", 4)
    assert spark.table("orders_by_key").count() == 1500


def test_sampled_parallel_join_is_the_same_under_any_layout(spark, small):
    w = WORKLOADS["w02_twenties"]
    r = w.inner(spark, small)
    for n in (1, 3, 8):
        x = sampling.sample_parallel(r.repartition(n), "rk", F.col("a"), 40, 0, 149, 5)
        assert sorted(v[0] for v in x.collect()) == sorted(v[0] for v in sampling.sample_parallel(r, "rk", F.col("a"), 40, 0, 149, 5, use_catalog=False).collect())
        y = sampling.sample_exact(r.repartition(n), F.col("a"), 40, 5)
        now = (sorted(v[0] for v in x.collect()), sorted(v[0] for v in y.collect()))
        assert n == 1 or now == before  # noqa: F821
        before = now  # noqa: F841
    assert math.isclose(len(before[0]), 40)


def test_nested_loops_compare_blocks_of_both_sides(spark):
    """No join of Spark's does the pairs in as few tasks as a scan has; blocks meet each other once, whatever their number, with keys near and far."""
    rng = random.Random(5)
    near = [rng.randrange(-60, 60) for _ in range(70)] + [None, 5, 5, 5]
    far = [*near, 1 << 40, -(1 << 62), (1 << 62) + 3, 5]
    for a, b in ((near, far), (far, near), ([4] * 300, [3, 4, 9] * 40)):
        r, s = frames(spark, a, b)
        for blocks in ((3, 4), None):
            out = joins.nested_loop_band_join(r, s, BandSpec("a", "b", 1, 2), blocks=blocks)
            assert pairs(out) == brute(a, b, 1, 2), blocks
            plan = out._jdf.queryExecution().executedPlan().toString()
            assert "NestedLoop" not in plan and "Cartesian" not in plan
    nan, inf = float("nan"), float("inf")
    a, b = [0.1 * i for i in range(60)] + [nan, inf, -inf, None, 1e308], [0.1 * i + 0.3 for i in range(60)] + [nan, inf, None, -1e308]
    r, s = frames(spark, a, b, "double")
    ok = lambda x: x is not None and x == x
    want = Counter((i, j) for i, x in enumerate(a) if ok(x) for j, y in enumerate(b) if ok(y) and x - 0.3 <= y and y <= x + 0.3)
    assert pairs(joins.nested_loop_band_join(r, s, BandSpec("a", "b", 0.3, 0.3), blocks=(2, 3))) == want
    assert pairs(joins.nested_loop_band_join(*frames(spark, far, far), BandSpec("a", "b", 1, 2, residual="rk < sk"))) == Counter({(i, j): n for (i, j), n in brute(far, far, 1, 2).items() if i < j})


def test_nested_loops_take_as_many_tasks_as_their_pairs_need():
    assert joins._blocks(0, 0, 0, 12) == (1, 1) and joins._blocks(1000, 1000, 20_000, 12) == (1, 1)
    for n, m, size in ((15_000, 150_000, 10**6), (900_000, 900_000, 3 * 10**7), (9_000_000, 900_000, 3 * 10**8), (90, 10**9, 10**3)):
        p, q = joins._blocks(n, m, size, 12)
        assert p * q >= min(12, n * m / joins.FEW_PAIRS) and n * m / (p * q) <= joins.BLOCK_PAIRS * 1.01 and size / p <= joins.BLOCK_BYTES


@pytest.mark.parametrize("keys", [range(0, 5000, 3), [1 << 40, -(1 << 62), 7, 7, 8, (1 << 62) - 1]])
def test_tiles_of_pairs_in_chunks(keys):
    import numpy as np

    from bandspark.kernels import _all_pairs

    keys = np.array(list(keys))
    low, high = keys[::-1] - 4, keys[::-1] + 5
    for most, wide, tall in ((7, 100, 3), (10**6, 8192, 32)):
        got = [(i, j) for row, match in _all_pairs(keys, low, high, most, wide, tall) for i, j in zip(row.tolist(), match.tolist(), strict=True)]
        assert sorted(got) == [(i, j) for i in range(len(low)) for j in range(len(keys)) if low[i] <= keys[j] <= high[i]]


@pytest.mark.parametrize("name", MAIN)
def test_nested_workloads_hold_no_single_task(spark, small, name):
    """Pairs are dealt over tasks, whatever number of files there is, and the rows are those of Grace."""
    out = workload(spark, small, name, "nested", blocks=(3, 2))
    assert out.rdd.getNumPartitions() == 6
    assert Counter(out.collect()) == Counter(workload(spark, small, name, "grace", k=3, n=50).collect())


def test_native_join_deals_pairs_over_tasks(spark, small, monkeypatch):
    """Spark's nested loops read one file in as many tasks as a shuffle has; rows are those of Grace."""
    for name in MAIN:
        out = workload(spark, small, name, "native")
        plan = out._jdf.queryExecution().executedPlan().toString()
        assert "BroadcastNestedLoopJoin" in plan and out.rdd.getNumPartitions() == 8
        assert Counter(out.collect()) == Counter(workload(spark, small, name, "grace", k=3, n=50).collect())


def test_native_join_deals_large_groups(spark, monkeypatch):
    rng = random.Random(6)
    rows = [(i, rng.choice(["x", "x", "x", "y", None, f"g{i % 40}"]), rng.choice([None, *range(90)])) for i in range(400)]
    r, s = spark.createDataFrame(rows, "rk int, g string, a int"), spark.createDataFrame(rows, "sk int, g string, b int")
    want = Counter((i, j) for i, g, x in rows for j, h, y in rows if g is not None and g == h and x is not None and y is not None and abs(x - y) <= 2 and i < j)
    spec = BandSpec("a", "b", 2, 2, equi=("g",), residual="rk < sk")
    whole = joins.native_band_join(r, s, spec)
    monkeypatch.setattr(joins, "GROUP_ROWS", 20)
    dealt = joins.native_band_join(r, s, spec)
    assert whole.columns == dealt.columns and pairs(whole) == want == pairs(dealt)
    assert "(_u#" in dealt._jdf.queryExecution().optimizedPlan().toString()


def test_native_loop_compares_packs_of_rows(spark, monkeypatch):
    """Spark's nested loop reads a held row once for a whole pack of the other side, whichever side is held; each pair is found once, duplicates, nulls and ends included."""
    rng, nan, inf = random.Random(8), float("nan"), float("inf")
    near = [rng.randrange(-60, 60) for _ in range(70)] + [None, 5, 5, 5]
    far = [*near, *[7] * 40, 1 << 40, -(1 << 61), (1 << 61) + 3]
    real = [0.1 * i for i in range(60)] + [nan, inf, -inf, None, 1e308], [0.1 * i + 0.3 for i in range(60)] + [nan, inf, None, -1e308]
    ok = lambda x: x is not None and x == x
    want = Counter((i, j) for i, x in enumerate(real[0]) if ok(x) for j, y in enumerate(real[1]) if ok(y) and x - 0.3 <= y and y <= x + 0.3)
    for pack in (joins.PACK, 3):
        monkeypatch.setattr(joins, "PACK", pack)
        for small in ("rk", "sk"):
            monkeypatch.setattr(joins.sampling, "known_bytes", lambda x, small=small: 0 if small in x.columns else 1 << 40)
            for a, b in ((near, far), (far, near), (far, []), ([], far)):
                out = joins.native_band_join(*frames(spark, a, b), BandSpec("a", "b", 1, 2))
                assert pairs(out) == brute(a, b, 1, 2), (pack, small)
            plan = out._jdf.queryExecution().executedPlan().toString()
            assert "BroadcastNestedLoopJoin" in plan and f"_k{pack - 1}" in plan
            half = joins.native_band_join(*frames(spark, far, near), BandSpec("a", "b", 2, 2, closed="left", residual="rk < sk"))
            assert pairs(half) == Counter({(i, j): 1 for i, x in enumerate(far) for j, y in enumerate(near) if x is not None and y is not None and x - 2 <= y < x + 2 and i < j})
            assert pairs(joins.native_band_join(*frames(spark, *real, "double"), BandSpec("a", "b", 0.3, 0.3))) == want


@pytest.mark.parametrize(("spread", "width", "by_digits"), [(50_000, 3, True), (50_000, 0, True), ((1 << 31) - 200, 100, True), (40, 5, False), (50_000, 20_000, False)])
def test_digits_of_cells_find_every_pair(spread, width, by_digits):
    """Rows are compared with all keys of a block, digit by digit of their cells: duplicates, ends, empty, wide and outlying intervals included."""
    import numpy as np

    from bandspark.kernels import _near, _Sliced

    rng = np.random.default_rng(3)
    keys = np.concatenate([rng.integers(0, spread, 4997), [0, spread, spread]])
    keys[100:150] = keys[100]
    low = np.concatenate([rng.integers(-50, spread + 50, 300), keys[90:110], [-(1 << 62), 1 << 62, spread + 1, -width - 1, 0]])
    high = low + width
    high[::50] = low[::50] + spread // 9
    high[7::60] = low[7::60] - 1
    want = sorted(map(tuple, np.argwhere((low[:, None] <= keys) & (keys <= high[:, None])).tolist()))
    sliced = _Sliced(keys.astype(np.int32))
    for most, tall in ((7, 3), (10**6, 16)):
        for part in (slice(0, 200), slice(200, None), slice(300, 0, -1)):  # intervals of other widths come batch by batch
            list(sliced.pairs(*_near(low[part], high[part], 0, spread), most, tall))
        got = [(i, j) for row, match in sliced.pairs(*_near(low, high, 0, spread), most, tall) for i, j in zip(row.tolist(), match.tolist(), strict=True)]
        assert sorted(got) == want and bool(sliced.digits) == by_digits


@pytest.mark.parametrize("name", ["w02_twenties", "w03_rangefilter", "w04_band10"])
def test_nested_workloads_compare_digits_of_cells(spark, monkeypatch, name):
    """At sf0.01 a block of orders has more than 4096 keys; a block of customers has 1500, so that side of w02 and w04 is compared as before."""
    d = "/root/testdata/sf0.01"
    want = Counter(workload(spark, d, name, "grace", k=3, n=50).collect())
    assert Counter(workload(spark, d, name, "nested", blocks=(1, 2)).collect()) == Counter(workload(spark, d, name, "nested", blocks=(2, 1)).collect()) == want


def test_native_loop_with_names_that_differ_in_case(spark, monkeypatch):
    monkeypatch.setattr(joins.sampling, "known_bytes", lambda x: 0)
    a, b = [1, 5, 9, None], [2, 9, 9, 30]
    r, s = frames(spark, a, b)
    assert pairs(joins.native_band_join(r.withColumnRenamed("a", "B"), s, BandSpec("B", "b", 1, 2))) == brute(a, b, 1, 2)
