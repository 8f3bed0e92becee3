"""Helpers that the training-data operators share."""

from __future__ import annotations

import tempfile
import uuid
from collections.abc import Iterator

import numpy as np
import pyarrow as pa
from pyspark.sql import DataFrame, SparkSession
from pyspark.sql import functions as F

LOWEST = -(1 << 63)


def table(spark: SparkSession, sf_dir: str, name: str) -> DataFrame:
    return spark.read.parquet(f"{sf_dir}/{name}.parquet")


def shared_dir(spark: SparkSession) -> str:
    """The folder all executors share; a local one is made only where the session names none."""
    named = spark.conf.get("spark.checkpoint.dir", None) or spark.sparkContext.getConf().get("spark.checkpoint.dir")
    if not named:
        found = spark.sparkContext._jsc.sc().getCheckpointDir()
        if found.isDefined():
            return found.get()
        if not spark.sparkContext.master.startswith("local"):
            raise RuntimeError("spark.checkpoint.dir must name a folder that all executors share")
        named = "file://" + tempfile.mkdtemp(prefix="bandspark-")
        spark.sparkContext.setCheckpointDir(named)
    return named


#: Spark's own switch that removes a query's shuffle files when the query ends
_TIDY = "spark.sql.classic.shuffleDependency.fileCleanup.enabled"


def saved(df: DataFrame, name: str) -> DataFrame:
    """df written to the shared folder and read again: later readers start from files, not from lineage, so its shuffle files go at once."""
    spark = df.sparkSession
    path = f"{shared_dir(spark)}/{name}-{uuid.uuid4().hex}"
    before = spark.conf.get(_TIDY, None)
    spark.conf.set(_TIDY, "true")
    try:
        df.write.parquet(path)
    finally:
        spark.conf.unset(_TIDY) if before is None else spark.conf.set(_TIDY, before)
    out = spark.read.schema(df.schema).parquet(path)
    out.saved_at = path
    return out


def discard(*frames: DataFrame) -> None:
    """Deletes tables that saved() made and nobody reads any more."""
    for df in frames:
        path = df.sparkSession._jvm.org.apache.hadoop.fs.Path(df.saved_at)
        path.getFileSystem(df.sparkSession._jsc.hadoopConfiguration()).delete(path, True)


#: Spark's own bound on the bytes of a batch for a Python worker
_BATCH = "spark.sql.execution.arrow.maxBytesPerBatch"


def light_batches(spark: SparkSession, most: int = 1 << 21) -> None:
    """From now on batches of about most bytes go to the session's Python workers, unless it names a size of its own.

    Spark holds a batch several times outside its heap while it is written, and what native memory that takes is not given back.
    """
    if spark.conf.get(_BATCH, None) is None:
        spark.conf.set(_BATCH, str(most))


def doc_text(docs: DataFrame, *more: str) -> DataFrame:
    """(doc_id long, text string, more...) by name; whatever else the table holds is left behind."""
    return docs.select(F.col("doc_id").cast("long").alias("doc_id"), F.coalesce(F.col("text").cast("string"), F.lit("")).alias("text"), *more)


def held_out(modulus: int):
    """True for rows whose checksum of the id (null: empty text) leaves no remainder."""
    return F.pmod(F.crc32(F.coalesce(F.col("doc_id").cast("string"), F.lit("")).cast("binary")), F.lit(modulus)) == 0


def blob(column: pa.ChunkedArray | pa.Array) -> tuple[np.ndarray, np.ndarray]:
    """All bytes of a binary or string column end to end, and the n + 1 places where rows start."""
    if isinstance(column, pa.ChunkedArray):
        column = column.combine_chunks() if column.num_chunks != 1 else column.chunk(0)
    if isinstance(column, pa.ChunkedArray):  # no rows, or too much for one chunk
        column = pa.concat_arrays([c.cast(pa.large_binary()) for c in column.chunks]) if column.num_chunks else pa.array([], pa.large_binary())
    column = column.cast(pa.large_binary())
    if column.null_count:
        column = column.fill_null(b"")
    if not len(column):
        return np.zeros(0, np.uint8), np.zeros(1, np.int64)
    starts = np.frombuffer(column.buffers()[1], np.int64)[column.offset : column.offset + len(column) + 1]
    data = np.frombuffer(column.buffers()[2], np.uint8) if column.buffers()[2] is not None else np.zeros(0, np.uint8)
    return data[starts[0] : starts[-1]], starts - starts[0]


def row_ranges(starts: np.ndarray, most: int = 1 << 19) -> Iterator[tuple[int, int]]:
    """Ranges of rows of about most bytes (one row at least): what array work on bytes holds at once."""
    a = 0
    while a < len(starts) - 1:
        b = max(a + 1, int(np.searchsorted(starts, starts[a] + most, "right")) - 1)
        yield a, b
        a = b


def small_batches(batches: Iterator[pa.RecordBatch], column: str = "text", most: int = 1 << 21) -> Iterator[pa.RecordBatch]:
    """The same rows in batches whose column has about most bytes."""
    for b in batches:
        for x, y in row_ranges(blob(b[column])[1], most):
            yield b.slice(x, y - x)


def words_at(data: np.ndarray, spare: int = 128) -> np.ndarray:
    """The eight bytes from each place as one big-endian number; zeros follow the end."""
    padded = np.concatenate([data, np.zeros(spare + 8, np.uint8)])
    return np.ndarray((len(data) + spare,), ">u8", padded, strides=(1,)).astype(np.uint64)


def summed(df: DataFrame, make, size: int) -> np.ndarray:
    """The sum over all rows' partitions of a vector of ``size`` that make(batch) gives: partials meet in eight tasks."""

    def partial(batches: Iterator[pa.RecordBatch]) -> Iterator[pa.RecordBatch]:
        total = np.zeros(size)
        for b in batches:
            total += make(b)
        yield pa.RecordBatch.from_pydict({"part": [total.tobytes()]})

    def add(batches: Iterator[pa.RecordBatch]) -> Iterator[pa.RecordBatch]:
        total = np.zeros(size)
        for b in batches:
            for x in b["part"]:
                total += np.frombuffer(x.as_buffer(), np.float64)
        yield pa.RecordBatch.from_pydict({"part": [total.tobytes()]})

    parts = df.mapInArrow(partial, "part binary").repartition(8).mapInArrow(add, "part binary").collect()
    return sum((np.frombuffer(r[0], np.float64) for r in parts), np.zeros(size))


def components(links: DataFrame, name: str = "components") -> DataFrame:
    """(id, component_id) for every id of links(a, b): the smallest id that links reach.

    Each round hooks every id with a smaller neighbour to the least of them, follows the hooks to the roots of their trees
    by pointer jumps, and goes on with the links between roots.  An id that is not hooked in a round either is alone, or has taken in
    a neighbour, or gets a smaller neighbour and is hooked in the next, so two rounds at least halve the roots that still
    have links; rounds end when no link is left.  Each round is joins and min() with map-side combination.
    """
    edges = saved(links.selectExpr("greatest(a, b) AS a", "least(a, b) AS b").where("a <> b").distinct(), name)
    labels = saved(edges.selectExpr("a AS id").union(edges.selectExpr("b AS id")).distinct().selectExpr("id", "id AS label"), name)
    while edges.limit(1).count():
        tree = saved(edges.groupBy("a").agg(F.min("b").alias("up")), name)
        while True:
            jump = tree.join(tree.selectExpr("a AS up", "up AS higher"), "up", "left").selectExpr("a", "coalesce(higher, up) AS up", "higher IS NOT NULL AS moved")
            jump, old = saved(jump, name), tree
            discard(old)
            tree = jump.select("a", "up")
            tree.saved_at = jump.saved_at
            if not jump.where("moved").limit(1).count():
                break
        old = labels, edges, tree
        labels = saved(labels.join(tree.selectExpr("a AS label", "up"), "label", "left").selectExpr("id", "coalesce(up, label) AS label"), name)
        ends = edges.join(tree, "a").selectExpr("up AS x", "b").join(tree.selectExpr("a AS b", "up AS y"), "b", "left").selectExpr("x", "coalesce(y, b) AS y")
        edges = saved(ends.where("x <> y").selectExpr("greatest(x, y) AS a", "least(x, y) AS b").distinct(), name)
        discard(*old)
    out = labels.select("id", F.col("label").alias("component_id"))
    out.saved_at = labels.saved_at
    return out
