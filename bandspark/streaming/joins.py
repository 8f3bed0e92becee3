"""Band joins of streams."""

from __future__ import annotations

from datetime import timedelta

from pyspark.sql import DataFrame
from pyspark.sql import functions as F

from bandspark.operators.joins import band_join
from bandspark.spec import BandSpec


def stream_static(stream: DataFrame, static: DataFrame, spec: BandSpec, sink, checkpoint: str, **trigger):
    """Each micro-batch is the outer side of a band join with the static inner side; sink(rows, batch_id) stores them."""

    def batch(rows: DataFrame, number: int) -> None:
        sink(band_join(static, rows, spec), number)

    return stream.writeStream.foreachBatch(batch).option("checkpointLocation", checkpoint).trigger(**(trigger or {"availableNow": True})).start()


def stream_stream(r: DataFrame, s: DataFrame, left: str, right: str, c1: timedelta, c2: timedelta, delay: timedelta = timedelta(minutes=1)) -> DataFrame:
    """Two streams by event time.

    Streams join on equality only, so time is cut into cells as long as the band: an inner row has one cell, an outer row those that its
    interval meets, and each pair meets in the inner row's cell once.  State of each side is dropped once the watermark and the band have passed.
    """
    width = max(int((c1 + c2).total_seconds() * 1_000_000), 1)
    micros = lambda x: int(x.total_seconds() * 1_000_000)
    late = f"{int(delay.total_seconds() * 1000)} milliseconds"
    cell = lambda t: F.floor(t / width).cast("bigint")
    a = r.withWatermark(left, late).withColumn("_cell", cell(F.unix_micros(F.col(left))))
    at = F.unix_micros(F.col(right))
    b = s.withWatermark(right, late).withColumn("_cell_s", F.explode(F.sequence(cell(at - micros(c2)), cell(at + micros(c1)))))
    interval = lambda x: F.expr(f"make_dt_interval({x.days}, 0, 0, {x.seconds}.{x.microseconds:06d})")
    band = (F.col(right) >= F.col(left) - interval(c1)) & (F.col(right) <= F.col(left) + interval(c2))
    return a.join(b, (F.col("_cell") == F.col("_cell_s")) & band).drop("_cell", "_cell_s")


def matches_per_window(joined: DataFrame, time: str, length: str = "1 hour", slide: str | None = None, gap: str | None = None) -> DataFrame:
    """(window, matches) over tumbling, sliding or session windows of the joined stream or table."""
    w = F.session_window(time, gap) if gap else F.window(time, length, slide)
    return joined.groupBy(w.alias("window")).agg(F.count("*").alias("matches"))


def late_rows(query) -> int:
    """Rows that a stream's operators dropped because they came after the watermark had passed them."""
    return sum(int(o.get("numRowsDroppedByWatermark", 0)) for p in query.recentProgress for o in p.get("stateOperators", []))


def stateful_merge(r: DataFrame, s: DataFrame, left: str, right: str, c1: timedelta, c2: timedelta, key: str, r_id: str, s_id: str, delay: timedelta = timedelta(minutes=1)) -> DataFrame:
    """The sort-merge window kept as state per key: (key, r_id, s_id) for streams whose batches may arrive in any order.

    State holds both sides in order of time; what arrives bisects into the other side.  A row is dropped once the watermark has passed the end
    of its band, as no row that may still arrive can match it; rows behind the watermark itself may find their partners gone.
    """
    import numpy as np
    import pandas as pd

    low, high = int(c1.total_seconds() * 1_000_000), int(c2.total_seconds() * 1_000_000)
    late = f"{int(delay.total_seconds() * 1000)} milliseconds"
    side = lambda df, n, t, i: df.select(F.col(t).alias("at"), F.col(key).cast("string").alias("k"), F.lit(n).alias("side"), F.unix_micros(F.col(t)).alias("t"), F.col(i).cast("long").alias("id"))
    both = side(r, 0, left, r_id).unionByName(side(s, 1, right, s_id)).withWatermark("at", late)
    reach = ((low, high), (high, low))  # how far below and above a row of each side its partners lie

    def pairs(mine, theirs, below: int, above: int):
        first = np.searchsorted(theirs[0], mine[0] - below, "left")
        n = np.maximum(np.searchsorted(theirs[0], mine[0] + above, "right") - first, 0)
        index = np.repeat(first - (np.cumsum(n) - n), n) + np.arange(n.sum())
        return np.repeat(mine[1], n), theirs[1][index]

    def ordered(*parts):
        t, i = (np.concatenate([p[j] for p in parts]).astype(np.int64) for j in (0, 1))
        order = np.argsort(t, kind="stable")
        return t[order], i[order]

    def step(name, frames, state):
        held = state.get if state.exists else ([], [], [], [])
        held = [(np.array(held[2 * n], np.int64), np.array(held[2 * n + 1], np.int64)) for n in (0, 1)]
        out = []
        for frame in frames:
            new = [ordered((f["t"].to_numpy(), f["id"].to_numpy())) for f in (frame[frame["side"] == n] for n in (0, 1))]
            old = pairs(new[0], held[1], *reach[0])
            met = pairs(new[1], held[0], *reach[1])
            out += [old, met[::-1], pairs(new[0], new[1], *reach[0])]
            held = [ordered(held[n], new[n]) for n in (0, 1)]
        passed = state.getCurrentWatermarkMs() * 1000
        # a row at t meets rows from t - below to t + above: none can come once t + above lies behind the watermark
        held = [tuple(x[held[n][0] + reach[n][1] >= passed] for x in held[n]) for n in (0, 1)]
        state.update(tuple(x.tolist() for n in (0, 1) for x in held[n]))
        yield pd.DataFrame({"k": name[0], "r_id": np.concatenate([x for x, _ in out]), "s_id": np.concatenate([y for _, y in out])})

    held = "r_t array<long>, r_id array<long>, s_t array<long>, s_id array<long>"
    return both.groupBy("k").applyInPandasWithState(step, "k string, r_id long, s_id long", held, "append", "EventTimeTimeout")
