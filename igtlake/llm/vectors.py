"""What the two vector searches share: valid rows, packing, local top-k, merging."""

from __future__ import annotations

import numpy as np
from pyspark.sql import Column, DataFrame, Window
from pyspark.sql import functions as F


def valid_vectors(table: DataFrame, id_col: str, vector_col: str) -> DataFrame:
    """(vec_id, v array<double>): vectors that aren't empty, without null or non-finite components.

    Rows that repeat a vec_id count once, with their smallest vector.
    """
    v = F.transform(F.col(vector_col), lambda x: x.cast("double"))
    fine = F.coalesce(F.size("v") > 0, F.lit(False)) & ~F.exists("v", lambda x: x.isNull() | F.isnan(x) | (F.abs(x) == F.lit(float("inf"))))
    rows = table.select(F.col(id_col).cast("long").alias("vec_id"), v.alias("v")).where(F.col("vec_id").isNotNull() & F.coalesce(fine, F.lit(False)))
    return rows.groupBy("vec_id").agg(F.min("v").alias("v"))


def by_length(rows: DataFrame) -> list[tuple[DataFrame, int, int]]:
    """For each length of the vectors in ``rows``: its rows, the length and their number.

    Vectors of different lengths have no distance or inner product, so each length is searched by itself.
    """
    sizes = sorted((r["d"], r["count"]) for r in rows.groupBy(F.size("v").alias("d")).count().collect())  # a row a length
    return [(rows.where(F.size("v") == d), d, n) for d, n in sizes]


def slices(rows: int, per_slice: int) -> int:
    return max(1, -(-rows // per_slice))


def sliced(col: str, n: int) -> Column:
    return F.pmod(F.xxhash64(col), F.lit(n)).cast("int")


def best(ids: np.ndarray, keys: np.ndarray, k: int) -> np.ndarray:
    """Positions of the k smallest keys, ties to the smaller id; ``ids`` ascend."""
    if len(keys) <= k:
        return np.lexsort((ids, keys))
    edge = np.partition(keys, k - 1)[k - 1]
    under, at = np.flatnonzero(keys < edge), np.flatnonzero(keys == edge)
    chosen = np.concatenate([under, at[: k - len(under)]])
    return chosen[np.lexsort((ids[chosen], keys[chosen]))]


def merged(found: DataFrame, k: int, order: Column) -> DataFrame:
    """The k best of each query over all slices; a task passes on no more than k rows of a query."""
    w = Window.partitionBy("query_id").orderBy(order, F.col("vec_id"))
    return found.withColumn("rank", F.row_number().over(w)).where(F.col("rank") <= k).select("query_id", F.col("rank").cast("int").alias("rank"), "vec_id", "score")
