"""The experiment relations and joins on the given tables."""

from __future__ import annotations

from collections.abc import Callable
from dataclasses import dataclass
from datetime import timedelta

from pyspark.sql import DataFrame, SparkSession
from pyspark.sql import functions as F

from bandspark.sources.tables import load
from bandspark.spec import BandSpec

TUPLE_BYTES = 188


def hundreds(df: DataFrame, key: str = "o_orderkey") -> DataFrame:
    return df.withColumn("hundreds", F.col(key) * 100)


def hundreds_plus1(df: DataFrame, key: str = "o_orderkey") -> DataFrame:
    return df.withColumn("hundreds_plus1", F.col(key) * 100 + 1)


def twenties(df: DataFrame, key: str = "c_custkey") -> DataFrame:
    return df.withColumn("twenties", F.col(key) * 20)


def twenty_wrap(df: DataFrame, key: str = "o_orderkey") -> DataFrame:
    """Ten values above each multiple of twenty."""
    return df.withColumn("twenty_wrap", F.floor(F.col(key) / 10) * 20 + F.col(key) % 10)


def spread(df: DataFrame, step: int, key: str = "o_orderkey") -> DataFrame:
    return df.withColumn(f"spread{step}", F.col(key) * step)


def bench_relation(spark: SparkSession, n: int, step: int, seed: int = 0, parts: int = 8) -> DataFrame:
    """(id, a, payload): n rows of TUPLE_BYTES in random order, generated where they are used."""
    rows = spark.range(0, n, 1, parts).select("id", (F.col("id") * step).alias("a"), F.rpad(F.col("id").cast("string"), TUPLE_BYTES - 16, "x").alias("payload"))
    h = F.xxhash64("id", F.lit(seed))
    return rows.repartition(parts, h).sortWithinPartitions(h)


@dataclass(frozen=True)
class Workload:
    """Two relations, a band, and the pair of columns that identifies an answer."""

    inner: Callable[[SparkSession, str], DataFrame]
    outer: Callable[[SparkSession, str], DataFrame]
    spec: BandSpec
    key: str  # of the inner relation, dense from 0


def _orders(f, *c):
    return lambda spark, d: f(load(spark, d, "orders", ["o_orderkey"])).select("o_orderkey", *c)


def _pick(name: str, **columns: str):
    return lambda spark, d: load(spark, d, name).selectExpr(*(f"{v} AS {k}" for k, v in columns.items()))


def _where(rel, condition: str):
    return lambda spark, d: rel(spark, d).where(condition)


def _named(rel, **columns: str):
    return lambda spark, d: rel(spark, d).selectExpr(*(f"{v} AS {k}" for k, v in columns.items()))


_W1R = _named(_orders(hundreds, "hundreds"), rk="o_orderkey", a="hundreds")
_W1S = _named(_orders(hundreds_plus1, "hundreds_plus1"), sk="o_orderkey", b="hundreds_plus1")
_W2R = lambda spark, d: twenties(load(spark, d, "customer", ["c_custkey", "c_mktsegment"])).selectExpr("c_custkey AS rk", "twenties AS a", "c_mktsegment AS segment")
_W2S = _named(_orders(twenty_wrap, "twenty_wrap"), sk="o_orderkey", b="twenty_wrap")
_W3R = _named(_orders(lambda df: spread(df, 20), "spread20"), rk="o_orderkey", a="spread20")
_W3S = _named(_orders(lambda df: spread(df, 100), "spread100"), sk="o_orderkey", b="spread100")
_RE = _pick("events", rk="event_id", a="ts", ru="user_id", re="event_type")
_SE = _pick("events", sk="event_id", b="ts", su="user_id", se="event_type")
_S = lambda n: timedelta(seconds=n)
_AB = lambda c1, c2, **o: BandSpec("a", "b", c1, c2, **o)

WORKLOADS = {
    "w01_equal": Workload(_W1R, _W1S, _AB(1, 1), "rk"),
    "w01a_onesided_low": Workload(_W1R, _W1S, _AB(1, 0), "rk"),
    "w01a_onesided_high": Workload(_W1R, _W1S, _AB(0, 1), "rk"),
    "w02_twenties": Workload(_W2R, _W2S, _AB(1, 1), "rk"),
    "w03_rangefilter": Workload(_W3R, _W3S, _AB(50, 50), "rk"),
    "w04_band10": Workload(_W2R, _W2S, _AB(5, 5), "rk"),
    "w09_sigma": Workload(_where(_W2R, "segment = 'BUILDING'"), _W2S, _AB(1, 1), "rk"),
    "w10_events_sym": Workload(_where(_RE, "re = 'error'"), _where(_SE, "se = 'purchase'"), _AB(_S(60), _S(60)), "rk"),
    "w11_events_onesided": Workload(_where(_RE, "re = 'signup'"), _where(_SE, "se = 'click'"), _AB(_S(0), _S(300)), "rk"),
    "w12_events_self": Workload(_RE, _SE, _AB(_S(10), _S(10), residual="rk < sk"), "rk"),
    "w13_events_same_user": Workload(_RE, _SE, _AB(_S(3600), _S(3600), equi=(("ru", "su"),), residual="rk < sk"), "rk"),
    "w14_acctbal": Workload(_pick("supplier", rk="s_suppkey", a="s_acctbal", nation="s_nationkey"), _pick("customer", sk="c_custkey", b="c_acctbal"), _AB(5.0, 5.0), "rk"),
    "w15_price": Workload(_pick("part", rk="p_partkey", a="p_retailprice"), _pick("lineitem", sk="l_orderkey", line="l_linenumber", b="l_extendedprice"), _AB(0.05, 0.05), "rk"),
    "w16_dates": Workload(_pick("orders", rk="o_orderkey", a="o_orderdate"), _pick("lineitem", sk="l_orderkey", line="l_linenumber", b="l_shipdate"), _AB(timedelta(0), timedelta(days=30), equi=(("rk", "sk"),)), "rk"),
    "w17_disjoint": Workload(_pick("customer", rk="c_custkey", a="c_acctbal"), _pick("orders", sk="o_orderkey", b="o_totalprice"), _AB(0.5, 0.5), "rk"),
    "w19_doclen": Workload(_pick("documents", rk="doc_id", a="n_chars", rl="lang"), _pick("documents", sk="doc_id", b="n_chars", sl="lang"), _AB(2, 2, equi=(("rl", "sl"),), residual="rk < sk"), "rk"),
    "w20_vector": Workload(_pick("embeddings", rk="vec_id", a="CAST(embedding[0] AS DOUBLE)"), _pick("embeddings", sk="vec_id", b="CAST(embedding[0] AS DOUBLE)"), _AB(0.0005, 0.0005, residual="rk < sk"), "rk"),
    "w21_next_turn": Workload(_pick("conversations", rk="conv_id", a="turn"), _pick("conversations", sk="conv_id", b="turn"), _AB(-1, 1, equi=(("rk", "sk"),)), "rk"),
    "w22_pagelen": Workload(_pick("pages", rk="page_id", a="length(html)"), _pick("pages", sk="page_id", b="length(html)"), _AB(5, 5, residual="rk < sk"), "rk"),
}
#: not to be made, only counted
HEAVY = (_pick("part", rk="p_partkey", a="p_size"), _pick("lineitem", sk="l_orderkey", b="CAST(l_quantity AS BIGINT)"))
