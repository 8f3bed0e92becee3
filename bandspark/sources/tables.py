"""Scans, stores and declustering."""

from __future__ import annotations

import tempfile
import uuid

from pyspark.sql import DataFrame, SparkSession
from pyspark.sql import functions as F

TABLES = ("region", "nation", "customer", "supplier", "part", "orders", "lineitem", "events", "documents", "embeddings", "pages", "benchmark", "labels", "conversations")


def load(spark: SparkSession, sf_dir: str, name: str, columns: list[str] | None = None) -> DataFrame:
    df = spark.read.parquet(f"{sf_dir}/{name}.parquet")
    return df.select(*columns) if columns else df


def read(spark: SparkSession, path: str, fmt: str, schema: str, **options) -> DataFrame:
    """csv, json, orc, text, parquet, binaryFile, always with a stated schema: no file is read to infer one."""
    reader = spark.read.format(fmt).options(**options)
    return reader.load(path) if fmt in ("text", "binaryFile") else reader.schema(schema).load(path)


def register(spark: SparkSession, sf_dir: str, names: tuple[str, ...] = TABLES) -> None:
    for name in names:
        load(spark, sf_dir, name).createOrReplaceTempView(name)


def shared_dir(spark: SparkSession) -> str:
    """The folder all executors share; a local one is made only where the session names none."""
    named = spark.conf.get("spark.checkpoint.dir", None) or spark.sparkContext.getConf().get("spark.checkpoint.dir")
    if named:
        return named
    found = spark.sparkContext._jsc.sc().getCheckpointDir()
    if found.isDefined():
        return found.get()
    if not spark.sparkContext.master.startswith("local"):
        raise RuntimeError("spark.checkpoint.dir must name a folder that all executors share")
    spark.sparkContext.setCheckpointDir("file://" + tempfile.mkdtemp(prefix="bandspark-"))
    return spark.sparkContext._jsc.sc().getCheckpointDir().get()


def stored(df: DataFrame, name: str) -> DataFrame:
    """df written to the shared folder and read again."""
    path = f"{shared_dir(df.sparkSession)}/{name}-{uuid.uuid4().hex}"
    df.write.parquet(path)
    return df.sparkSession.read.schema(df.schema).parquet(path)


def write_result(df: DataFrame, path: str, mode: str = "errorifexists") -> None:
    df.write.mode(mode).parquet(path)


def drain(df: DataFrame) -> None:
    """Makes every row and stores none: for timing."""
    df.write.format("noop").mode("overwrite").save()


def decluster(df: DataFrame, key: str, p: int, how: str = "range") -> DataFrame:
    if how == "range":
        return df.repartitionByRange(p, key)
    if how == "hash":
        return df.repartition(p, key)
    if how == "roundrobin":
        return df.repartition(p)
    raise ValueError(f"no such declustering: {how!r}")


def clustered_table(df: DataFrame, name: str, key: str, buckets: int) -> None:
    """A bucketed and sorted table, the nearest thing to a clustered index."""
    df.write.bucketBy(buckets, key).sortBy(key).mode("overwrite").saveAsTable(name)


def shuffled(df: DataFrame, key: str, seed: int = 0) -> DataFrame:
    """Random order that every run repeats."""
    return df.orderBy(F.xxhash64(key, F.lit(seed)))
