"""Exact inner-product top-k as a Voronoi nearest-neighbour join.

With a bound M on squared norms, x becomes (x, sqrt(M - x.x)) and a query (q, 0); then the
squared distance is q.q + M - 2 q.x, so nearest means largest inner product. Pivots, more of
them for more rows, divide queries and data into cells. From summaries alone (each data
cell's k + 1 smallest distances to its pivot, each query cell's largest) every query cell
gets a radius that surely holds its k best; the triangle inequality over the pivots then
tells which rows can matter to it, and only those are sent there. Query cells are put into
one group only if they want nearly the same rows, as the cells' quantiles of distances tell,
and cut where they hold more than ``QUERIES`` queries; rows meet a group in slices of about
``ROWS``, so neither a common vector nor a full cell makes a large task. Scores are
integers, computed exactly.

Defined cases: vectors that are null, empty or hold null or non-finite components take no
part; vectors are compared with those of their own length; fewer than k candidates give
fewer rows; ties go to the smaller vec_id; rows repeating a vec_id count once, with the
smallest of their vectors; empty tables give empty results; further columns are ignored.
"""

from __future__ import annotations

import numpy as np
import pandas as pd
import pyarrow as pa
from pyspark.sql import Column, DataFrame, SparkSession, Window
from pyspark.sql import functions as F

from .common import Workspace, pieces
from .vectors import best, by_length, merged, sliced, slices, valid_vectors

#: Pivots: a quarter of the root of the rows, within these bounds.
LEAST_PIVOTS, MOST_PIVOTS = 16, 1024
QUERIES, ROWS = 2048, 32_768
#: Quantiles of a cell's distances that stand for its rows when groups are formed.
BINS = 32
#: A query cell joins a group if that sends at most this share more rows than the group wants already.
WASTE = 0.25


def pivot_count(rows: int) -> int:
    return min(MOST_PIVOTS, max(LEAST_PIVOTS, int(rows**0.5 / 4)))


def _unpack(column: pa.Array, d: int) -> np.ndarray:
    return np.frombuffer(b"".join(column.to_pylist()), "<i8").reshape(-1, d)


def _assign(pivots: np.ndarray, bound: float, d: int, query: Column | None):
    """Each row's cell and distance to the pivot; rows are (vec_id, packed vector, is_query)."""

    def near(x: np.ndarray, last: np.ndarray) -> tuple[np.ndarray, np.ndarray]:
        at = np.sqrt(np.maximum(((x**2).sum(1) + last**2)[:, None] + (pivots**2).sum(1) - 2 * (x @ pivots[:, :-1].T + np.outer(last, pivots[:, -1])), 0))
        cell = at.argmin(axis=1)
        return cell, at[np.arange(len(x)), cell]

    def run(batches):
        for batch in pieces(batches, 8192):
            x = _unpack(batch.column(1), d).astype(np.float64)
            cell, r = near(x, np.sqrt(np.maximum(bound - (x**2).sum(1), 0)))
            qcell, qr = near(x, np.zeros(len(x)))
            yield pa.RecordBatch.from_arrays([*batch.columns, pa.array(cell, pa.int32()), pa.array(r), pa.array(qcell, pa.int32()), pa.array(qr)], names=["vec_id", "v", "is_query", "cell", "r", "qcell", "qr"])

    return run


def _pack(d: int):
    def run(batches):
        for batch in pieces(batches, 8192):
            flat = batch.column(1).flatten().to_numpy(zero_copy_only=False).astype("<i8").reshape(-1, d)
            yield pa.RecordBatch.from_arrays([batch.column(0), pa.array([r.tobytes() for r in flat], pa.binary()), batch.column(2)], names=["vec_id", "v", "is_query"])

    return run


def _solve(d: int, k: int, small: bool):
    def run(left: pd.DataFrame, right: pd.DataFrame) -> pd.DataFrame:
        kind = np.float64 if small else np.int64
        right = right.sort_values("vec_id")
        x = np.frombuffer(b"".join(right["v"]), "<i8").reshape(-1, d).astype(kind)
        ids, out = right["vec_id"].to_numpy(), []
        for at in range(0, len(left), 256):
            part = left.iloc[at : at + 256]
            scores = np.frombuffer(b"".join(part["v"]), "<i8").reshape(-1, d).astype(kind) @ x.T
            for q, row in zip(part["vec_id"].to_numpy(), scores, strict=True):
                own = np.searchsorted(ids, q)
                other = np.delete(np.arange(len(ids)), own) if own < len(ids) and ids[own] == q else np.arange(len(ids))
                chosen = other[best(ids[other], -row[other], k)]
                out.append(pd.DataFrame({"query_id": q, "vec_id": ids[chosen], "score": row[chosen].astype(np.int64)}))
        return pd.concat(out) if out else pd.DataFrame({"query_id": [], "vec_id": [], "score": []}).astype("int64")

    return run


def wanted(between: np.ndarray, cell: np.ndarray, r: np.ndarray, u: float, theta: float) -> np.ndarray:
    """Which rows, of these cells and distances to their pivots, can be within ``theta`` of a query at most ``u`` from its pivot."""
    away = between[cell]
    return np.maximum(np.maximum(away - u - r, r - away - u), 0) <= theta


class Plan:
    """For each query cell: its first group, its number of groups, largest distance to the pivot and radius."""

    def __init__(self, cells: list[tuple[int, float, int]], between: np.ndarray, near: tuple[np.ndarray, np.ndarray], bins: tuple[np.ndarray, np.ndarray, np.ndarray], k: int, slack: float):
        """``cells``: (cell, largest distance, queries); ``near``: the k + 1 smallest distances of each data cell; ``bins``: (cell, distance, rows) that stand for the data."""
        self.between, self.cells, self.groups = between, [], 0
        open_: list[list] = []  # group, what it wants of the bins, queries
        for q, u, n in sorted(cells, key=lambda c: -c[2]):
            reach = np.sort(u + between[q][near[0]] + near[1])
            theta, u = (reach[k] if len(reach) > k else np.inf) + slack, u + slack
            cut = slices(n, QUERIES)
            mine = wanted(between[q], bins[0], bins[1], u, theta)
            found = None
            if cut == 1:
                for g in open_:
                    more = bins[2][mine & ~g[1]].sum()
                    less = bins[2][g[1] & ~mine].sum()
                    if g[2] + n <= QUERIES and more + less <= WASTE * bins[2][mine | g[1]].sum():
                        found = g
                        break
            if found is None:
                found = [self.groups, mine, n]
                self.groups += cut
                if cut == 1:
                    open_.append(found)
            else:
                found[1], found[2] = found[1] | mine, found[2] + n
            self.cells.append((q, found[0], cut, u, theta))

    def send(self, cell: np.ndarray, r: np.ndarray) -> np.ndarray:
        """(rows, groups): which groups want which rows."""
        out = np.zeros((len(cell), self.groups), bool)
        for q, first, cut, u, theta in self.cells:
            out[:, first : first + cut] |= wanted(self.between[q], cell, r, u, theta)[:, None]
        return out


def _one_length(ws: Workspace, rows: DataFrame, d: int, total: int, is_query: Column, k: int, scale: int) -> DataFrame | None:
    ints = rows.select("vec_id", F.transform("v", lambda x: F.floor(x * scale).cast("long")).alias("v"), F.coalesce(is_query, F.lit(False)).alias("is_query"))
    packed = ws.keep(ints.mapInArrow(_pack(d), "vec_id long, v binary, is_query boolean"), f"packed{d}")
    bound = float(ints.agg(F.max(F.aggregate("v", F.lit(0.0), lambda a, x: a + x.cast("double") * x.cast("double")))).first()[0])
    sample = packed.orderBy(F.xxhash64("vec_id"), "vec_id").limit(pivot_count(total)).toArrow()
    p = np.unique(_unpack(sample["v"].combine_chunks(), d).astype(np.float64), axis=0)
    pivots = np.column_stack([p, np.sqrt(np.maximum(bound - (p**2).sum(1), 0))])
    dealt = ws.keep(packed.mapInArrow(_assign(pivots, bound, d, None), "vec_id long, v binary, is_query boolean, cell int, r double, qcell int, qr double"), f"dealt{d}")

    order = Window.partitionBy("cell").orderBy("r")
    nearest = dealt.select("cell", "r").withColumn("i", F.row_number().over(order)).where(F.col("i") <= k + 1).select("cell", "r").toArrow()
    groups = dealt.where("is_query").groupBy("qcell").agg(F.max("qr").alias("u"), F.count(F.lit(1)).alias("n")).orderBy("qcell").collect()
    if not groups:
        return None
    spread = dealt.groupBy("cell").agg(F.percentile_approx("r", [(i + 0.5) / BINS for i in range(BINS)], 1000).alias("r"), F.count(F.lit(1)).alias("n")).collect()
    bins = tuple(np.array(x) for x in zip(*[(c["cell"], r, c["n"] / BINS) for c in spread for r in c["r"]], strict=True))
    between = np.sqrt(np.maximum(((pivots**2).sum(1)[:, None] + (pivots**2).sum(1) - 2 * pivots @ pivots.T), 0))
    plan = Plan([(g["qcell"], g["u"], g["n"]) for g in groups], between, (nearest["cell"].to_numpy(), nearest["r"].to_numpy()), bins, k, 1e-6 * (1 + bound**0.5))  # type: ignore[arg-type]
    parts = slices(total, ROWS)

    def send(batches):
        for batch in pieces(batches, 8192):
            row, group = np.nonzero(plan.send(batch.column(2).to_numpy(), batch.column(3).to_numpy()))
            yield pa.RecordBatch.from_arrays([batch.column(0).take(pa.array(row)), batch.column(1).take(pa.array(row)), pa.array(group, pa.int32())], names=["vec_id", "v", "g"])

    data = dealt.select("vec_id", "v", "cell", "r").mapInArrow(send, "vec_id long, v binary, g int").withColumn("s", sliced("vec_id", parts))
    first = F.create_map(*[F.lit(x) for q, a, c, _, _ in plan.cells for x in (q, a)])
    cuts = F.create_map(*[F.lit(x) for q, a, c, _, _ in plan.cells for x in (q, c)])
    queries = dealt.where("is_query").select("vec_id", "v", (first[F.col("qcell")] + F.pmod(F.xxhash64("vec_id"), cuts[F.col("qcell")])).cast("int").alias("g")).withColumn("s", F.explode(F.sequence(F.lit(0), F.lit(parts - 1))))
    found = queries.groupBy("g", "s").cogroup(data.groupBy("g", "s")).applyInPandas(_solve(d, k, bound < 2**52), "query_id long, vec_id long, score long")
    return merged(found, k, F.col("score").desc())


def exact_topk(spark: SparkSession, table: DataFrame, is_query: Column, k: int, *, scale: int = 256) -> DataFrame:
    """(query_id, rank, vec_id, score): the k largest inner products of floor(scale * x) for rows where ``is_query`` holds (a condition on vec_id)."""
    ws = Workspace(spark, "exact-topk")
    out = spark.createDataFrame([], "query_id long, rank int, vec_id long, score long")
    for rows, d, total in by_length(ws.keep(valid_vectors(table, "vec_id", "embedding"), "valid")):
        found = _one_length(ws, rows, d, total, is_query, k, scale)
        out = out if found is None else out.unionByName(found)
    return out
