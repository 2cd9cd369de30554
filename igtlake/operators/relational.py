"""Relational operators around the methods that Spark has no single word for."""

from __future__ import annotations

from pyspark.sql import Column, DataFrame, Window
from pyspark.sql import functions as F


def asof_join(left: DataFrame, right: DataFrame, by: str, ts: str, value: str) -> DataFrame:
    """Adds the latest ``value`` of ``right`` at or before each row of ``left``; one shuffle on ``by``, one sort.

    Both sides are put together and the value is carried forward, so no pair is formed.
    """
    a = left.withColumn("__side", F.lit(1)).withColumn("__value", F.lit(None).cast(dict(right.dtypes)[value]))
    b = right.select(by, ts, F.lit(0).alias("__side"), F.col(value).alias("__value"))
    w = Window.partitionBy(by).orderBy(ts, "__side").rowsBetween(Window.unboundedPreceding, Window.currentRow)
    both = a.unionByName(b, allowMissingColumns=True).withColumn("asof_value", F.last("__value", ignorenulls=True).over(w))
    return both.where("__side = 1").drop("__side", "__value")


def interval_join(left: DataFrame, right: DataFrame, by: str, left_ts: str, right_ts: str, seconds: int) -> DataFrame:
    """Pairs of equal ``by`` with right_ts in [left_ts, left_ts + seconds]: an equi-join on time buckets, then the exact test."""
    bucket = lambda c: F.floor(F.unix_timestamp(F.col(c).cast("timestamp")) / seconds)
    a = left.withColumn("__b", bucket(left_ts)).withColumn("__b", F.explode(F.array("__b", F.col("__b") + 1)))
    b = right.withColumn("__b", bucket(right_ts)).withColumnRenamed(by, "__by")
    return a.join(b, (F.col(by) == F.col("__by")) & (a["__b"] == b["__b"])).where((F.col(right_ts) >= F.col(left_ts)) & (F.col(right_ts) <= F.col(left_ts) + F.make_interval(secs=F.lit(seconds)))).drop("__b", "__by")


def band_join(rows: DataFrame, value: str, bands: DataFrame, low: str, high: str, width: int) -> DataFrame:
    """Rows with low <= value <= high: bands are cut into buckets of ``width``, joined by bucket, then tested."""
    cut = bands.withColumn("__b", F.explode(F.sequence(F.floor(F.col(low) / width), F.floor(F.col(high) / width))))
    return rows.withColumn("__b", F.floor(F.col(value) / width)).join(cut, "__b").where(F.col(value).between(F.col(low), F.col(high))).drop("__b")


def salted_join(big: DataFrame, small: DataFrame, key: str, salts: int) -> DataFrame:
    """An equi-join whose hot keys are dealt over ``salts`` tasks; the other side is repeated as often."""
    a = big.withColumn("__s", F.pmod(F.xxhash64(*big.columns), F.lit(salts)).cast("int"))
    b = small.withColumn("__s", F.explode(F.sequence(F.lit(0), F.lit(salts - 1))))
    return a.join(b, [key, "__s"]).drop("__s")


def hash_sample(rows: DataFrame, key: str, share: float, seed: str) -> DataFrame:
    """A repeatable share of rows, by the hash of a key."""
    return rows.where(F.conv(F.substring(F.sha2(F.concat(F.lit(seed), F.col(key).cast("string")), 256), 1, 8), 16, 10).cast("long") < int(share * 2**32))


def cosine(a: Column, b: Column) -> Column:
    dot = lambda x, y: F.aggregate(F.zip_with(x, y, lambda p, q: p.cast("double") * q.cast("double")), F.lit(0.0), lambda s, v: s + v)
    return F.try_divide(dot(a, b), F.sqrt(dot(a, a) * dot(b, b)))
