"""Band joins from SQL."""

from __future__ import annotations

from pyspark.sql import Column, DataFrame, SparkSession
from pyspark.sql import functions as F

from bandspark.operators.joins import band_join
from bandspark.sampling import bucket_of
from bandspark.spec import BandSpec, parse_band


def band_sql(spark: SparkSession, inner: str, outer: str, predicate: str, columns: str = "*", **options) -> DataFrame:
    """SELECT columns FROM inner r JOIN outer s ON predicate, by the partitioned methods instead of nested loops."""
    out = band_join(spark.table(inner), spark.table(outer), parse_band(predicate), **options)
    return out.selectExpr(*[c.strip() for c in columns.split(",")])


def band_join_with(s: DataFrame, spec: BandSpec, **options):
    """For DataFrame.transform: r.transform(band_join_with(s, spec))."""
    return lambda r: band_join(r, s, spec, **options)


def register_bucket(spark: SparkSession, name: str, splits: list[float]) -> None:
    """A SQL function that gives a value's bucket."""
    import numpy as np
    import pandas as pd

    array = np.array(splits)

    @F.pandas_udf("int")
    def find(x):
        return pd.Series(np.searchsorted(array, x.to_numpy(), "right").astype("int32"))

    spark.udf.register(name, find)


def band_bucket(c: Column, splits: list) -> Column:
    return bucket_of(c, splits)


def register_probe(spark: SparkSession, name: str = "band_probe") -> None:
    """A table function over (_bkt, _side, _key, _low, _high, _id), partitioned by _bkt and ordered by (_side, _key): (r_id, s_id) pairs."""
    from bisect import bisect_left, bisect_right

    from pyspark.sql.functions import udtf

    @udtf(returnType="r_id bigint, s_id bigint", useArrow=True)  # rows travel in Arrow batches
    class Probe:
        def __init__(self):
            self.keys, self.ids = [], []

        def eval(self, row):
            if row["_side"] == 0:
                self.keys.append(row["_key"])
                self.ids.append(row["_id"])
            else:
                for k in range(bisect_left(self.keys, row["_low"]), bisect_right(self.keys, row["_high"])):
                    yield self.ids[k], row["_id"]

    spark.udtf.register(name, Probe)


def ks_error(value: Column, splits: list) -> Column:
    """Aggregate: the largest difference between the wanted and the true percentile of the splits."""
    k, n = len(splits) + 1, F.count(value)
    return F.greatest(*(F.abs(F.sum((value < F.lit(x)).cast("long")) / n - F.lit((i + 1) / k)) for i, x in enumerate(splits)), F.lit(0.0))
