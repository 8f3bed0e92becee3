"""Queries by name, and the SQL that gives the same rows."""

from __future__ import annotations

from collections.abc import Callable
from functools import partial

from pyspark.sql import DataFrame, Observation, SparkSession, Window
from pyspark.sql import functions as F

from bandspark import experiments, metrics, routing, sampling
from bandspark.functions.sql import band_sql, ks_error
from bandspark.operators import joins, kinds
from bandspark.operators.joins import band_join
from bandspark.plans.cost import CostParams, Sizes, choose_algorithm, cost_dual_sorted, cost_grace, cost_hybrid, cost_nested_loop, cost_sortmerge, figure1
from bandspark.routing import sides
from bandspark.sources.tables import drain, load
from bandspark.sources.workloads import HEAVY, WORKLOADS
from bandspark.spec import BandSpec

# methods that each of the four main workloads runs by, and what they are given
METHODS = {
    "native": {}, "nested": {}, "grace": {"k": 6, "n": 200}, "hybrid": {}, "hybrid_half": {"fraction": 0.5}, "hybrid_hottest": {"k": 6, "n": 200, "resident": "hottest"}, "parallel": {"p": 5, "n": 250, "key": "rk"}, "sm_fused": {"k": 6, "n": 200},
    "sm_unfused": {"k": 4, "n": 100}, "sm_backup": {"k": 4}, "dual": {"k": 4}, "cogroup": {"k": 4}, "cell": {"k": 6, "n": 200}, "grid": {}, "resident": {},
}
MAIN = ("w01_equal", "w02_twenties", "w03_rangefilter", "w04_band10")


def workload(spark: SparkSession, sf_dir: str, name: str, strategy: str = "auto", **options) -> DataFrame:
    """The identifying columns of a workload's answer."""
    w = WORKLOADS[name]
    strategy = "hybrid" if strategy.startswith("hybrid_") else strategy  # with other memory or another resident bucket
    return _ids(band_join(w.inner(spark, sf_dir), w.outer(spark, sf_dir), w.spec, strategy, **options))


def _ids(out: DataFrame) -> DataFrame:
    return out.select(*[c for c in ("rk", "sk", "line", "a", "b") if c in out.columns])


def flagship(spark: SparkSession, sf_dir: str) -> DataFrame:
    return workload(spark, sf_dir, "w02_twenties", "hybrid", k=6, n=200)


def _kind(spark, sf_dir, how):
    w = WORKLOADS["w14_acctbal"]
    return kinds.band_join_kind(w.inner(spark, sf_dir).select("rk", "a"), w.outer(spark, sf_dir), w.spec, how, "rk", "sk", strategy="grace", k=6, n=100)


def _nearest(spark, sf_dir, direction):
    w = WORKLOADS["w14_acctbal"]
    return kinds.band_nearest(w.inner(spark, sf_dir).select("rk", "a"), w.outer(spark, sf_dir), w.spec, "rk", "sk", direction)


def _heavy(spark, sf_dir, c, by=None):
    return kinds.band_count_join(HEAVY[0](spark, sf_dir), HEAVY[1](spark, sf_dir), BandSpec("a", "b", c, c), by)


def _variable(spark, sf_dir):
    r = load(spark, sf_dir, "supplier").selectExpr("s_suppkey AS rk", "s_acctbal AS a")
    s = load(spark, sf_dir, "customer").selectExpr("c_custkey AS sk", "c_acctbal - 2 AS lo", "c_acctbal + c_nationkey AS hi")
    return kinds.variable_band_join(r, s, "a", "lo", "hi")


def _multi(spark, sf_dir):
    r = load(spark, sf_dir, "events").where("event_type = 'error'").selectExpr("event_id AS rk", "ts AS a", "value AS v")
    s = load(spark, sf_dir, "events").where("event_type = 'purchase'").selectExpr("event_id AS sk", "ts AS b", "value AS w")
    from datetime import timedelta

    return kinds.multi_band_join(r, s, [BandSpec.symmetric("a", "b", timedelta(seconds=600)), BandSpec("v", "w", 5.0, 10.0)])


def _agg_nation(spark, sf_dir):
    w = WORKLOADS["w14_acctbal"]
    out = band_join(w.inner(spark, sf_dir), w.outer(spark, sf_dir), w.spec)
    nation = load(spark, sf_dir, "nation", ["n_nationkey", "n_name"])  # 25 rows at every scale
    return out.groupBy("nation").agg(F.count("*").alias("matches"), F.round(F.avg(F.col("b") - F.col("a")), 6).alias("avg_gap")).join(F.broadcast(nation), F.col("nation") == F.col("n_nationkey")).select("n_name", "matches", "avg_gap")


def _agg_day(spark, sf_dir):
    w = WORKLOADS["w10_events_sym"]
    out = band_join(w.inner(spark, sf_dir), w.outer(spark, sf_dir), w.spec)
    return out.groupBy(F.to_date("a").alias("day")).agg(F.count("*").alias("matches"))


SEGMENTS = ("AUTOMOBILE", "BUILDING", "FURNITURE", "HOUSEHOLD", "MACHINERY")  # fixed values: c_mktsegment
FIXED = [1000.0 * x for x in (1, 2, 4, 8)]  # splits of c_acctbal or s_acctbal that the operator queries use


def _acct(spark, sf_dir):
    w = WORKLOADS["w14_acctbal"]
    return w.inner(spark, sf_dir).select("rk", "a"), w.outer(spark, sf_dir), w.spec


def _range_vector(spark, sf_dir):
    r, s, spec = _acct(spark, sf_dir)
    v = routing.range_vector(routing.route_inner(sides(r, s, spec).inner, FIXED))
    return v.selectExpr("_bkt AS bucket", "_low AS low", "_high AS high", "_n AS inner_rows")


def _survivors(spark, sf_dir):
    w = WORKLOADS["w03_rangefilter"]
    return metrics.filter_rate(w.inner(spark, sf_dir), w.outer(spark, sf_dir), w.spec).select("outer_rows", "surviving")


def _replication(spark, sf_dir):
    r, s, spec = _acct(spark, sf_dir)
    return metrics.replication(r, s, spec, FIXED).select("rows", "routed")


def _exact_counts(spark, sf_dir):
    r = load(spark, sf_dir, "orders", ["o_totalprice"])
    splits = sampling.quantiles_exact(r, F.col("o_totalprice"), 8)
    return r.groupBy(sampling.bucket_of(F.col("o_totalprice"), splits).alias("bucket")).agg(F.count("*").alias("n"))


def _occupancy(spark, sf_dir):
    ev = load(spark, sf_dir, "events", ["ts"]).select(F.timestamp_diff("SECOND", F.lit("2024-01-01").cast("timestamp_ntz"), F.col("ts")).alias("t"))
    days = [86400 * d for d in range(1, 30)]
    return routing.occupancy(ev, "t", 120, days).select("windows", "max_rows", F.round("avg_rows", 6).alias("avg_rows"))


def _sample_size(spark, sf_dir):
    rows = [(k, int(sampling.samples_for_fit(1 / 3, k))) for k in (4, 5, 6, 8, 10, 16)]
    return spark.createDataFrame(rows, "k int, samples int")


def _cost_curve(spark, sf_dir):
    rows = [(f / 10, round(cost_sortmerge(Sizes(500, 500, 40, f / 10), CostParams(), form).seconds, 6), form) for f in range(1, 11) for form in ("corrected", "printed")]
    return spark.createDataFrame(rows, "fraction double, seconds double, form string")


def _ks(spark, sf_dir):
    return load(spark, sf_dir, "customer", ["c_acctbal"]).agg(F.round(ks_error(F.col("c_acctbal"), FIXED), 9).alias("max_error"))


def _swapped(spark, sf_dir):
    w = WORKLOADS["w02_twenties"]
    return _ids(joins.swapped_band_join(w.inner(spark, sf_dir), w.outer(spark, sf_dir), w.spec, joins.grace_band_join, k=4, n=200))


def _other_band(spark, sf_dir, **spec):
    w = WORKLOADS["w02_twenties"]
    return _ids(band_join(w.inner(spark, sf_dir), w.outer(spark, sf_dir), BandSpec("a", "b", **spec)))


def _by_sql(spark, sf_dir):
    w = WORKLOADS["w02_twenties"]
    w.inner(spark, sf_dir).createOrReplaceTempView("band_sql_inner")
    w.outer(spark, sf_dir).createOrReplaceTempView("band_sql_outer")
    return band_sql(spark, "band_sql_inner", "band_sql_outer", "s.b between r.a - 3 and r.a + 5e0", "rk, sk, a, b")


def _parts(spark, sf_dir):
    """Matches of W9 with the segment of R and the priority of S."""
    w = WORKLOADS["w02_twenties"]
    out = band_join(w.inner(spark, sf_dir), w.outer(spark, sf_dir), w.spec)
    orders = load(spark, sf_dir, "orders", ["o_orderkey", "o_orderpriority"])
    return out.join(orders, out["sk"] == orders["o_orderkey"]).select("segment", F.col("o_orderpriority").alias("priority"))


def _grouped(spark, sf_dir, how):
    df = _parts(spark, sf_dir)
    if how == "pivot":
        return df.groupBy("priority").pivot("segment", list(SEGMENTS)).agg(F.count(F.lit(1))).na.fill(0)
    n = F.count("*").alias("matches")
    if how == "sets":
        return df.groupingSets([[F.col("segment")], [F.col("priority")]], "segment", "priority").agg(n)
    return getattr(df, how)("segment", "priority").agg(n)


def _lateral(spark, sf_dir):
    r, s, _ = _acct(spark, sf_dir)
    return spark.sql("SELECT rk, sk, a, b FROM {r} r, LATERAL (SELECT sk, b FROM {s} s WHERE r.a - 5.0D <= s.b AND s.b <= r.a + 5.0D)", r=r, s=s)


def _gaps(spark, sf_dir):
    """Each event's distance from its user's events before and after it, which are the nearest two of a self band join."""
    w = Window.partitionBy("user_id").orderBy("ts", "event_id")
    us = lambda a, b: F.timestamp_diff("MICROSECOND", a, b)
    ev = load(spark, sf_dir, "events", ["event_id", "user_id", "ts"])
    return ev.select("event_id", us(F.lag("ts").over(w), F.col("ts")).alias("since"), us(F.col("ts"), F.lead("ts").over(w)).alias("until"), F.first_value("event_id").over(w).alias("first"))


def _ranks(spark, sf_dir):
    w = Window.partitionBy("rk").orderBy(F.abs(F.col("b") - F.col("a")), "sk")
    out = workload(spark, sf_dir, "w14_acctbal")
    return out.select("rk", "sk", F.rank().over(w).alias("place"), F.dense_rank().over(w).alias("dense"), F.round(F.percent_rank().over(w), 9).alias("share"), F.ntile(3).over(w).alias("third"))


def _json(spark, sf_dir):
    ev = load(spark, sf_dir, "events", ["event_type", "props"]).select("event_type", F.get_json_object("props", "$.k").cast("long").alias("k"))
    r, s = (ev.where(F.col("event_type") == t).select(F.col("k").alias(c)) for t, c in (("error", "a"), ("purchase", "b")))
    return kinds.band_count_join(r, s, BandSpec("a", "b", 1, 2), "b")


def _users(spark, sf_dir):
    w = WORKLOADS["w12_events_self"]
    out = band_join(w.inner(spark, sf_dir), w.outer(spark, sf_dir), w.spec)
    return out.agg(F.count("*").alias("matches"), F.count_distinct("ru").alias("users"), (F.approx_count_distinct("ru", 0.01) > 0).alias("any"))


def _sets(spark, sf_dir):
    """Answers of a wider band that a narrower one lacks, and those that two halves share, as bags."""
    wide, low, high = (_other_band(spark, sf_dir, c1=x, c2=y).select("rk", "b") for x, y in ((3, 3), (3, 0), (0, 3)))
    return wide.exceptAll(low).withColumn("part", F.lit("above")).unionByName(low.intersectAll(high).withColumn("part", F.lit("both")))


def _observed(spark, sf_dir):
    r, s, spec = _acct(spark, sf_dir)
    seen = Observation()
    routed = routing.route_inner(sides(r, s, spec).inner, FIXED)
    drain(routed.observe(seen, F.min("_x").alias("low"), F.max("_x").alias("high"), F.count("*").alias("inner_rows")))
    return spark.createDataFrame([(seen.get["low"], seen.get["high"], seen.get["inner_rows"])], "low double, high double, inner_rows long")


def _profile(spark, sf_dir):
    p = metrics.match_profile(workload(spark, sf_dir, "w02_twenties"), "rk", "sk")
    return p.select("rows", "inner_matched", "outer_matched", F.round("per_inner", 9).alias("per_inner"), F.round("per_outer", 9).alias("per_outer"))


def _window_rows(spark, sf_dir):
    ev = load(spark, sf_dir, "events", ["ts"]).select(F.timestamp_diff("SECOND", F.lit("2024-01-01").cast("timestamp_ntz"), F.col("ts")).alias("b"))
    return metrics.window_rows(ev, BandSpec("b", "b", 300, 600), [86400 * d for d in range(1, 30)]).select("windows", "max_rows", F.round("avg_rows", 6).alias("avg_rows"))


def _accuracy(spark, sf_dir):
    rows = [(n, round(sampling.ks_halfwidth(n), 9), sampling.samples_for_error(1 / n**0.25), sampling.samples_constant_skew(n, 2, 30), sampling.samples_linear(n, 2, 30), sampling.resident_loss(n, 4, 5)) for n in (64, 256, 1024, 4096)]
    return spark.createDataFrame(rows, "n int, halfwidth double, for_error int, constant_skew int, linear int, pages_lost double")


GRID = [(f / 10, k, n) for f in (1, 3, 5, 8) for k, n in ((2, 50), (4, 382), (5, 150), (20, 1000))]


def _cost_grid(spark, sf_dir):
    rows = []
    for f, k, n in GRID:
        z = Sizes(500, 800, 40, f, result_rows=20_000, replicas=1.1, survive=0.5)
        each = {
            "grace": cost_grace(z, k, n), "grace with answer": cost_grace(z, k, n, include_answer=True), "hybrid": cost_hybrid(z, k, n), "hybrid printed": cost_hybrid(z, k, n, form="printed"),
            "nested": cost_nested_loop(z), "dual": cost_dual_sorted(z, k, n),
        }
        rows += [(f, k, n, m, round(c.io_ms / 1000, 6), round(c.cpu_ms / 1000, 6)) for m, c in each.items()]
    return spark.createDataFrame(rows, "fraction double, k int, n int, method string, io double, cpu double")


def _figure(spark, sf_dir):
    return figure1(spark).withColumn("seconds", F.round("seconds", 6))


def _choice(spark, sf_dir):
    rows = [(f / 10, p.method, p.k, p.n) for f in range(1, 11) for p in [choose_algorithm(Sizes(500, 500, 40, f / 10))]]
    return spark.createDataFrame(rows, "fraction double, method string, k int, n int")


def queries() -> dict[str, Callable[[SparkSession, str], DataFrame]]:
    out = {f"{w}_{m}": partial(workload, name=w, strategy=m, **o) for w in MAIN for m, o in METHODS.items()}
    out |= {w: partial(workload, name=w) for w in WORKLOADS if w not in MAIN}
    out |= {f"w14_kind_{h}": partial(_kind, how=h) for h in ("left", "right", "full", "left_semi", "left_anti", "right_semi", "right_anti")}
    out |= {f"w14_nearest_{d}": partial(_nearest, direction=d) for d in ("nearest", "backward", "forward")}
    out |= {"w18_heavy_count": partial(_heavy, c=0), "w18b_heavy_count": partial(_heavy, c=1), "w18_count_by_size": partial(_heavy, c=1, by="b")}
    out |= {"variable_band": _variable, "multi_band": _multi, "w23_agg_nation": _agg_nation, "w23_agg_day": _agg_day}
    out |= {
        "measure_partition_counts_exact": _exact_counts, "measure_range_vector": _range_vector, "measure_range_filter": _survivors, "measure_replication": _replication,
        "measure_band_occupancy": _occupancy, "measure_sample_size": _sample_size, "measure_cost_sortmerge": _cost_curve, "measure_ks_error": _ks,
        "experiment_memory_sweep": experiments.memory_sweep, "experiment_skew": experiments.skew,
        "experiment_sampling": experiments.sampling_ablation,
    }
    out |= {f"{w}_grouped": partial(workload, name=w, strategy="grouped", k=6, n=500) for w in ("w13_events_same_user", "w16_dates", "w19_doclen", "w21_next_turn")} | {f"{w}_native": partial(workload, name=w, strategy="native") for w in ("w14_acctbal", "w19_doclen")}
    out |= {"w02_swapped": _swapped, "w00_equality": partial(_other_band, c1=0, c2=0), "w02_open_ends": partial(_other_band, c1=2, c2=3, closed="neither"), "w02_half_open": partial(_other_band, c1=2, c2=3, closed="left"), "w02_by_sql": _by_sql}
    out |= {f"w09_{h}": partial(_grouped, how=h) for h in ("rollup", "cube", "sets", "pivot")}
    out |= {"w14_lateral": _lateral, "w12_gaps": _gaps, "w14_ranks": _ranks, "json_band_count": _json, "w12_users": _users, "w02_set_operations": _sets}
    out |= {
        "measure_observed_range": _observed, "measure_match_profile": _profile, "measure_window_rows": _window_rows, "measure_accuracy": _accuracy, "measure_cost_grid": _cost_grid, "measure_cost_figure": _figure,
        "measure_algorithm_choice": _choice, "experiment_memory_sweep_unequal": partial(experiments.memory_sweep, workload="w02_twenties"), "experiment_memory_sweep_rangefilter": partial(experiments.memory_sweep, workload="w03_rangefilter"),
        "experiment_scaleup": experiments.scaleup, "experiment_scaleup_band10": partial(experiments.scaleup, workload="w04_band10"), "experiment_speedup": experiments.speedup, "experiment_sampling_share": experiments.sampling_share,
        "experiment_messages": experiments.sites_and_messages,
    }
    return {k: (lambda spark, sf_dir, f=f: f(spark, sf_dir)) for k, f in out.items()}


# the relations and predicates of the workloads in SQL

_REL = {
    "w01": ("SELECT o_orderkey AS rk, 100 * o_orderkey AS a FROM orders", "SELECT o_orderkey AS sk, 100 * o_orderkey + 1 AS b FROM orders"),
    "w02": ("SELECT c_custkey AS rk, 20 * c_custkey AS a, c_mktsegment AS segment FROM customer", "SELECT o_orderkey AS sk, 20 * (o_orderkey // 10) + o_orderkey % 10 AS b FROM orders"),
    "w03": ("SELECT o_orderkey AS rk, 20 * o_orderkey AS a FROM orders", "SELECT o_orderkey AS sk, 100 * o_orderkey AS b FROM orders"),
    "ev": ("SELECT event_id AS rk, ts AS a, user_id AS ru, event_type AS re FROM events", "SELECT event_id AS sk, ts AS b, user_id AS su, event_type AS se FROM events"),
    "w14": ("SELECT s_suppkey AS rk, s_acctbal AS a, s_nationkey AS nation FROM supplier", "SELECT c_custkey AS sk, c_acctbal AS b FROM customer"),
    "w15": ("SELECT p_partkey AS rk, p_retailprice AS a FROM part", "SELECT l_orderkey AS sk, l_linenumber AS line, l_extendedprice AS b FROM lineitem"),
    "w16": ("SELECT o_orderkey AS rk, o_orderdate AS a FROM orders", "SELECT l_orderkey AS sk, l_linenumber AS line, l_shipdate AS b FROM lineitem"),
    "w17": ("SELECT c_custkey AS rk, c_acctbal AS a FROM customer", "SELECT o_orderkey AS sk, o_totalprice AS b FROM orders"),
    "w19": ("SELECT doc_id AS rk, n_chars AS a, lang AS rl FROM documents", "SELECT doc_id AS sk, n_chars AS b, lang AS sl FROM documents"),
    "w20": ("SELECT vec_id AS rk, CAST(embedding[1] AS DOUBLE) AS a FROM embeddings", "SELECT vec_id AS sk, CAST(embedding[1] AS DOUBLE) AS b FROM embeddings"),
    "w21": ("SELECT conv_id AS rk, turn AS a FROM conversations", "SELECT conv_id AS sk, turn AS b FROM conversations"),
    "w22": ("SELECT page_id AS rk, length(html) AS a FROM pages", "SELECT page_id AS sk, length(html) AS b FROM pages"),
    "w18": ("SELECT p_partkey AS rk, p_size AS a FROM part", "SELECT l_orderkey AS sk, CAST(l_quantity AS BIGINT) AS b FROM lineitem"),
}
_PRED = {
    "w01_equal": ("w01", "1", "1", ""), "w01a_onesided_low": ("w01", "1", "0", ""), "w01a_onesided_high": ("w01", "0", "1", ""), "w02_twenties": ("w02", "1", "1", ""),
    "w03_rangefilter": ("w03", "50", "50", ""), "w04_band10": ("w02", "5", "5", ""), "w09_sigma": ("w02", "1", "1", "segment = 'BUILDING'"),
    "w10_events_sym": ("ev", "INTERVAL 60 SECOND", "INTERVAL 60 SECOND", "re = 'error' AND se = 'purchase'"), "w11_events_onesided": ("ev", "INTERVAL 0 SECOND", "INTERVAL 300 SECOND", "re = 'signup' AND se = 'click'"),
    "w12_events_self": ("ev", "INTERVAL 10 SECOND", "INTERVAL 10 SECOND", "rk < sk"), "w13_events_same_user": ("ev", "INTERVAL 3600 SECOND", "INTERVAL 3600 SECOND", "ru = su AND rk < sk"),
    "w14_acctbal": ("w14", "5.0::DOUBLE", "5.0::DOUBLE", ""), "w15_price": ("w15", "0.05::DOUBLE", "0.05::DOUBLE", ""), "w16_dates": ("w16", "INTERVAL 0 DAY", "INTERVAL 30 DAY", "rk = sk"),
    "w17_disjoint": ("w17", "0.5::DOUBLE", "0.5::DOUBLE", ""), "w19_doclen": ("w19", "2", "2", "rl = sl AND rk < sk"), "w20_vector": ("w20", "0.0005::DOUBLE", "0.0005::DOUBLE", "rk < sk"),
    "w21_next_turn": ("w21", "-1", "1", "rk = sk"), "w22_pagelen": ("w22", "5", "5", "rk < sk"),
}


def _from(name: str) -> str:
    rel, c1, c2, more = _PRED[name]
    r, s = _REL[rel]
    return f"({r}) r JOIN ({s}) s ON a - ({c1}) <= b AND b <= a + ({c2})" + (f" AND {more}" if more else "")


def _sql(name: str) -> str:
    line = "line, " if _PRED[name][0] in ("w15", "w16") else ""
    return f"SELECT rk, sk, {line}a, b FROM {_from(name)}"


def _buckets(x: str) -> str:
    return " + ".join(f"CAST({x} >= {v} AS INTEGER)" for v in FIXED)


def oracle_sql() -> dict[str, str]:
    out = {f"{w}_{m}": _sql(w) for w in MAIN for m in METHODS} | {w: _sql(w) for w in WORKLOADS if w not in MAIN}
    r, s = "(SELECT s_suppkey AS rk, s_acctbal AS a FROM supplier)", f"({_REL['w14'][1]})"
    on = "a - 5.0::DOUBLE <= b AND b <= a + 5.0::DOUBLE"
    out |= {f"w14_kind_{h}": f"SELECT rk, a, sk, b FROM {r} r {h.upper()} JOIN {s} s ON {on}" for h in ("left", "right", "full")}
    for side, (x, y, cols) in {"left": (r, s, "rk, a"), "right": (s, r, "sk, b")}.items():
        out |= {f"w14_kind_{side}_{k}": f"SELECT {cols} FROM {x} x WHERE {'NOT ' * (k == 'anti')}EXISTS (SELECT 1 FROM {y} y WHERE {on})" for k in ("semi", "anti")}
    bands = {"nearest": on, "backward": "a - 5.0::DOUBLE <= b AND b <= a", "forward": "a <= b AND b <= a + 5.0::DOUBLE"}
    out |= {f"w14_nearest_{d}": f"SELECT rk, a, sk, b FROM {r} r JOIN {s} s ON {p} QUALIFY row_number() OVER (PARTITION BY rk ORDER BY abs(b - a), sk) = 1" for d, p in bands.items()}
    r, s = (f"({x})" for x in _REL["w18"])
    # counts by value first: the pairs of the heavy workload are never made
    heavy = f"(SELECT a, count(*) AS m FROM {r} GROUP BY a) r JOIN (SELECT b, count(*) AS n FROM {s} GROUP BY b) s ON a - {{c}} <= b AND b <= a + {{c}}"
    out |= {f"w18{x}_heavy_count": f"SELECT CAST(coalesce(sum(m * n), 0) AS BIGINT) AS matches FROM {heavy.format(c=c)}" for x, c in (("", 0), ("b", 1))}
    out["w18_count_by_size"] = f"SELECT b, CAST(sum(m * n) AS BIGINT) AS matches FROM {heavy.format(c=1)} GROUP BY b"
    out["variable_band"] = "SELECT rk, a, sk, lo, hi FROM (SELECT s_suppkey AS rk, s_acctbal AS a FROM supplier) r JOIN (SELECT c_custkey AS sk, c_acctbal - 2 AS lo, c_acctbal + c_nationkey AS hi FROM customer) s ON lo <= a AND a <= hi"
    out["multi_band"] = "SELECT r.event_id AS rk, r.ts AS a, r.value AS v, s.event_id AS sk, s.ts AS b, s.value AS w FROM events r JOIN events s ON r.event_type = 'error' AND s.event_type = 'purchase' AND r.ts - INTERVAL 600 SECOND <= s.ts AND s.ts <= r.ts + INTERVAL 600 SECOND AND r.value - 5.0::DOUBLE <= s.value AND s.value <= r.value + 10.0::DOUBLE"
    out["w23_agg_nation"] = f"SELECT n_name, count(*) AS matches, round(avg(b - a), 6) AS avg_gap FROM {_from('w14_acctbal')} JOIN nation ON nation = n_nationkey GROUP BY n_name"
    out["w23_agg_day"] = f"SELECT CAST(a AS DATE) AS day, count(*) AS matches FROM {_from('w10_events_sym')} GROUP BY 1"
    out["measure_partition_counts_exact"] = "WITH q AS (SELECT quantile_disc(o_totalprice, [0.125, 0.25, 0.375, 0.5, 0.625, 0.75, 0.875]) AS v FROM orders) SELECT CAST(len(list_filter(list_distinct(v), lambda x: x <= o_totalprice)) AS INTEGER) AS bucket, count(*) AS n FROM orders, q GROUP BY 1"
    out["measure_range_vector"] = f"SELECT {_buckets('s_acctbal')} AS bucket, min(s_acctbal) AS low, max(s_acctbal) AS high, count(*) AS inner_rows FROM supplier GROUP BY 1"
    out["measure_range_filter"] = "SELECT count(*) AS outer_rows, count(*) FILTER (100 * o_orderkey BETWEEN (SELECT 20 * min(o_orderkey) - 50 FROM orders) AND (SELECT 20 * max(o_orderkey) + 50 FROM orders)) AS surviving FROM orders"
    out["measure_replication"] = f"SELECT count(*) AS rows, CAST(sum(1 + ({_buckets('c_acctbal + 5')}) - ({_buckets('c_acctbal - 5')})) AS BIGINT) AS routed FROM customer"
    out["measure_band_occupancy"] = "WITH t AS (SELECT date_diff('second', TIMESTAMP '2024-01-01', ts) AS t FROM events), n AS (SELECT count(*) OVER (ORDER BY t RANGE BETWEEN CURRENT ROW AND 120 FOLLOWING) AS n FROM t) SELECT count(*) AS windows, max(n) AS max_rows, round(avg(n), 6) AS avg_rows FROM n"
    out["measure_sample_size"] = "SELECT CAST(k AS INTEGER) AS k, CAST(ceil(round(power(1.628 / (1.0::DOUBLE / 3 - 1.0::DOUBLE / k), 2), 9)) AS INTEGER) AS samples FROM (VALUES (4), (5), (6), (8), (10), (16)) v(k)"
    out["measure_cost_sortmerge"] = """
WITH f AS (SELECT i / 10.0::DOUBLE AS f FROM range(1, 11) t(i))
SELECT f AS fraction, round((1000 * 45 + 40000 * log2(greatest(20000 * f, 1)) * 0.004 + 40000 * 0.01 + 40000 * log2(greatest(1 / f, 1)) * 0.031) / 1000, 6) AS seconds, 'corrected' AS form FROM f
UNION ALL SELECT f, round((1000 * 45 + 40000 * log2(greatest(20000 * f, 1)) * 0.004 + 1000 * 0.01 + 40000 * log2(greatest(500 / f, 1)) * 0.031) / 1000, 6), 'printed' FROM f"""
    more = {"w00_equality": "a = b", "w02_open_ends": "a - 2 < b AND b < a + 3", "w02_half_open": "a - 2 <= b AND b < a + 3", "w02_by_sql": "a - 3 <= b AND b <= a + 5", "w02_swapped": "a - 1 <= b AND b <= a + 1"}
    r, s = (f"({x})" for x in _REL["w02"])
    out |= {q: f"SELECT rk, sk, a, b FROM {r} r JOIN {s} s ON {p}" for q, p in more.items()}
    out |= {f"{w}_grouped": _sql(w) for w in ("w13_events_same_user", "w16_dates", "w19_doclen", "w21_next_turn")} | {f"{w}_native": _sql(w) for w in ("w14_acctbal", "w19_doclen")}
    parts = f"(SELECT segment, o_orderpriority AS priority FROM {_from('w02_twenties')} JOIN orders ON sk = o_orderkey)"
    for q, g in {"rollup": "ROLLUP (segment, priority)", "cube": "CUBE (segment, priority)", "sets": "GROUPING SETS ((segment), (priority))"}.items():
        out[f"w09_{q}"] = f"SELECT segment, priority, count(*) AS matches FROM {parts} GROUP BY {g}"
    out["w09_pivot"] = f"SELECT priority, {', '.join(f'count(*) FILTER (segment = {x!r}) AS {chr(34)}{x}{chr(34)}' for x in SEGMENTS)} FROM {parts} GROUP BY priority"
    out["w14_lateral"] = _sql("w14_acctbal")
    out["w12_gaps"] = "SELECT event_id, date_diff('microsecond', lag(ts) OVER w, ts) AS since, date_diff('microsecond', ts, lead(ts) OVER w) AS until, first_value(event_id) OVER w AS first FROM events WINDOW w AS (PARTITION BY user_id ORDER BY ts, event_id)"
    out["w14_ranks"] = f"SELECT rk, sk, CAST(rank() OVER w AS INTEGER) AS place, CAST(dense_rank() OVER w AS INTEGER) AS dense, round(percent_rank() OVER w, 9) AS share, CAST(ntile(3) OVER w AS INTEGER) AS third FROM ({_sql('w14_acctbal')}) WINDOW w AS (PARTITION BY rk ORDER BY abs(b - a), sk)"
    k = "CAST(regexp_extract(props, '([0-9]+)', 1) AS BIGINT)"
    out["json_band_count"] = f"SELECT b, CAST(sum(m * n) AS BIGINT) AS matches FROM (SELECT {k} AS a, count(*) AS m FROM events WHERE event_type = 'error' GROUP BY 1) JOIN (SELECT {k} AS b, count(*) AS n FROM events WHERE event_type = 'purchase' GROUP BY 1) ON a - 1 <= b AND b <= a + 2 GROUP BY b"
    out["w12_users"] = f"SELECT count(*) AS matches, count(DISTINCT ru) AS users, count(*) > 0 AS any FROM {_from('w12_events_self')}"
    band = lambda x, y: f"SELECT rk, b FROM {r} r JOIN {s} s ON a - {x} <= b AND b <= a + {y}"
    out["w02_set_operations"] = f"SELECT rk, b, 'above' AS part FROM (({band(3, 3)}) EXCEPT ALL ({band(3, 0)})) UNION ALL SELECT rk, b, 'both' FROM (({band(3, 0)}) INTERSECT ALL ({band(0, 3)}))"
    out["measure_observed_range"] = "SELECT min(s_acctbal) AS low, max(s_acctbal) AS high, count(*) AS inner_rows FROM supplier"
    out["measure_match_profile"] = f"SELECT count(*) AS rows, count(DISTINCT rk) AS inner_matched, count(DISTINCT sk) AS outer_matched, round(count(*) / count(DISTINCT rk), 9) AS per_inner, round(count(*) / count(DISTINCT sk), 9) AS per_outer FROM {_from('w02_twenties')}"
    out["measure_window_rows"] = out["measure_band_occupancy"].replace("120 FOLLOWING", "900 FOLLOWING")
    out["measure_accuracy"] = """
SELECT CAST(n AS INTEGER) AS n, round(1.628::DOUBLE / sqrt(n), 9) AS halfwidth, CAST(ceil(round(power(1.628::DOUBLE * power(n, 0.25::DOUBLE), 2), 9)) AS INTEGER) AS for_error,
    CAST(n * 225 AS INTEGER) AS constant_skew, CAST(n * 15 AS INTEGER) AS linear, n * (1.0::DOUBLE / 4 - 1.0::DOUBLE / 5) AS pages_lost FROM (VALUES (64), (256), (1024), (4096)) v(n)"""
    # unit costs in ms: comparison .001, key exchange .003, move .01, page in order 10, page at random 25
    out["measure_cost_grid"] = """
WITH z AS (
    SELECT f / 10.0::DOUBLE AS f, k, n, 500 * 1.0::DOUBLE AS r, 800 * 1.0::DOUBLE AS s, 800 * 1.1::DOUBLE * 0.5::DOUBLE AS t, log2(greatest(500 * 40.0::DOUBLE / k, 1)) AS own
    FROM (VALUES (1), (3), (5), (8)) a(f), (VALUES (2, 50), (4, 382), (5, 150), (20, 1000)) b(k, n)
), y AS (SELECT *, (r + s) * 40 * log2(k) * 0.001 + (r + t) * 40 * 0.01 + r * 40 * own * 0.004 + r * 40 * 0.01 + t * 40 * own * 0.001 AS part, n * 25 + (r + s) * 10 AS first FROM z),
x AS (
    SELECT *, 'grace' AS method, first + (r + t) * 35 AS io, part AS cpu FROM y
    UNION ALL SELECT *, 'grace with answer', first + (r + t) * 35 + 20000 / 40 * 10, part + 20000 * 0.01 FROM y
    UNION ALL SELECT *, 'hybrid', first + (k - 1) / k * (r + t) * 35, part FROM y
    UNION ALL SELECT *, 'hybrid printed', first + (k - 1) / k * r * 2 + t * 35, part FROM y
    UNION ALL SELECT *, 'nested', (r + ceil(r / (f * r)) * s) * 10, r * s * 1600 * 0.001 FROM y
    UNION ALL SELECT *, 'dual', first + (r + t) * 35, part + s * 40 * log2(greatest(s * 40 / k, 1)) * 0.004 FROM y
) SELECT f AS fraction, k, n, method, round(io / 1000, 6) AS io, round(cpu / 1000, 6) AS cpu FROM x"""
    figure = """
WITH f AS (SELECT i / 10.0::DOUBLE AS f FROM range(1, 11) t(i)),
sizes AS (
    SELECT f, v, k, f - 1.0::DOUBLE / k - CASE WHEN v = 'hybrid' THEN (k - 1) / 500.0::DOUBLE ELSE 0 END AS d FROM f, range(2, 501) t(k), (VALUES ('grace'), ('hybrid')) m(v) WHERE f < 1 AND k <= floor(500 * f)
), plans AS (
    SELECT f, v, k, greatest(ceil(round(power(1.628::DOUBLE / d, 2), 9)), k) AS n FROM sizes WHERE d > 0 AND ceil(round(power(1.628::DOUBLE / d, 2), 9)) <= 200000
    UNION ALL SELECT f, v, 1, 0 FROM f, (VALUES ('grace'), ('hybrid')) m(v) WHERE f >= 1
), priced AS (
    SELECT f, v, k, n, (n * 25 + 10000 + CASE WHEN v = 'hybrid' THEN (k - 1) * 1.0::DOUBLE / k ELSE 1 END * 35000 + 40000 * log2(k) * 0.001 + 400 + 20000 * log2(20000.0::DOUBLE / k) * 0.004 + 200 + 20000 * log2(20000.0::DOUBLE / k) * 0.001) / 1000 AS seconds FROM plans
), best AS (
    SELECT f AS fraction, v AS method, CAST(k AS INTEGER) AS k, CAST(n AS INTEGER) AS n, round(seconds, 6) AS seconds FROM priced QUALIFY row_number() OVER (PARTITION BY f, v ORDER BY seconds, k) = 1
    UNION ALL SELECT f, 'sortmerge', 1, 0, round((45000 + 40000 * log2(greatest(20000 * f, 1)) * 0.004 + 400 + 40000 * log2(greatest(1 / f, 1)) * 0.031) / 1000, 6) FROM f
) """
    out["measure_cost_figure"] = figure + "SELECT * FROM best"
    out["measure_algorithm_choice"] = figure + "SELECT fraction, method, k, n FROM best QUALIFY row_number() OVER (PARTITION BY fraction ORDER BY seconds) = 1"
    errors = ", ".join(f"abs(count(*) FILTER (c_acctbal < {x}) / count(*)::DOUBLE - {(i + 1) / 5})" for i, x in enumerate(FIXED))
    out["measure_ks_error"] = f"SELECT round(greatest({errors}), 9) AS max_error FROM customer"
    return out
