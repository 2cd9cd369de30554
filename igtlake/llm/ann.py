"""Approximate nearest neighbours: multi-index hashing over learned binary codes.

Rotations are learned on a bounded sample: principal axes, then alternating sign codes and
orthogonal fits that bring the rotated vectors near the corners of a cube; several such
rotations from different starts give at least ``BITS`` bits. A code is cut into ``PARTS``
substrings of sixteen bits, each with an index of its own. Of m substrings of two codes
within Hamming distance r at least one is within r // m, so probing each index in that ball
around the query's substring finds every code within r; full codes are then compared and the
vectors of those within r give exact distances.

The radius grows in two rounds. The first probes substrings with at most ``REACH`` flips, in
every slice, which retrieves every code within m (REACH + 1) - 1. The k-th distance found
tells how far a code of a nearer vector may be (``Codes.limit``, learned on the sample): where
that lies within the first radius the query is done, having seen few rows. For other queries,
whose neighbours are far apart, the second round goes to that limit, at most to the radius
that holds ``SHARE`` of the true neighbours within the sample, where neighbours are farther
apart than in the whole. A ball of that size covers most values of a substring, so there all
codes are compared instead of probing nearly all; a slice in which fewer than k codes lie
within the radius is searched with a larger one.

Every row is indexed. Rows are dealt into slices by a hash and meet blocks of queries there,
so sizes of tasks don't depend on what the vectors are; up to ``QUERIES`` queries a slice is
read and indexed once in a round.

Defined cases: vectors that are null, empty, zero or hold null or non-finite components take
no part; vectors are compared with those of their own length; fewer than k candidates give
fewer rows; ties go to the smaller vec_id; rows repeating a vec_id count once, with the
smallest of their vectors; empty tables give empty results; further columns are ignored.
"""

from __future__ import annotations

from itertools import combinations

import numpy as np
import pandas as pd
import pyarrow as pa
from pyspark.sql import Column, DataFrame, SparkSession
from pyspark.sql import functions as F

from .common import Workspace, pieces
from .vectors import best, by_length, merged, sliced, slices, valid_vectors

BITS, SHARE, SAMPLE = 128, 0.985, 4000
PARTS, REACH = BITS // 16, 1
#: Every code within this Hamming distance is retrieved by the first round.
FIRST = PARTS * (REACH + 1) - 1
QUERIES, ROWS = 8192, 16_384


class Codes:
    """The learned rotations: vectors to packed codes."""

    def __init__(self, sample: np.ndarray, bits: int = BITS, rounds: int = 25):
        rng = np.random.default_rng(7)
        self.mean = sample.mean(axis=0)
        x = sample - self.mean
        d = x.shape[1]
        axes = np.linalg.svd(x, full_matrices=False)[2] if len(x) >= d else np.eye(d)
        z, parts = x @ axes.T, []
        while sum(p.shape[1] for p in parts) < bits:
            r = np.linalg.qr(rng.normal(size=(d, d)))[0]
            for _ in range(rounds):
                u, _, v = np.linalg.svd(np.where(z @ r >= 0, 1.0, -1.0).T @ z)
                r = v.T @ u.T
            parts.append(axes.T @ r)
        self.rotation = np.concatenate(parts, axis=1)[:, :bits]
        self._learn_limits(sample, rng)

    def pack(self, x: np.ndarray) -> np.ndarray:
        """(rows, bits / 8) bytes."""
        return np.packbits((x - self.mean) @ self.rotation >= 0, axis=1)

    def _learn_limits(self, sample: np.ndarray, rng, steps: int = 32, rows: int = 200, quantile: float = 0.995) -> None:
        """For growing distances, the Hamming distance that nearly no two vectors so far apart exceed.

        Measured between rows of the sample and points moved off them in random directions.
        """
        x = sample[: min(rows, len(sample))]
        far = 2 * np.sqrt(((x - self.mean) ** 2).sum(axis=1).mean())
        self.grid, found, codes = np.linspace(0, far, steps + 1)[1:], [], self.pack(x)
        for away in self.grid:
            u = rng.normal(size=(8, *x.shape))
            moved = x + away * u / np.sqrt((u**2).sum(axis=-1, keepdims=True))
            found.append(np.quantile(np.concatenate([hamming(self.pack(y), codes) for y in moved]), quantile))
        self.most = np.ceil(np.maximum.accumulate(found)).astype(int)

    def limit(self, away: np.ndarray) -> np.ndarray:
        """The Hamming distance within which codes of vectors at this distance lie."""
        at = np.searchsorted(self.grid, away)
        return np.where(at < len(self.grid), self.most[np.minimum(at, len(self.grid) - 1)], self.rotation.shape[1])


def hamming(a: np.ndarray, b: np.ndarray) -> np.ndarray:
    return np.bitwise_count(a ^ b).sum(axis=-1, dtype=np.int64)


def radius(codes: np.ndarray, x: np.ndarray, k: int, share: float = SHARE, queries: int = 200) -> int:
    """The Hamming radius that holds ``share`` of the true k nearest of some rows of the sample."""
    found = []
    for i in range(min(queries, len(x))):
        away = ((x - x[i]) ** 2).sum(axis=1)
        away[i] = np.inf
        near = np.argsort(away, kind="stable")[: min(k, len(x) - 1)]
        found.append(hamming(codes[near], codes[i]))
    return int(np.ceil(np.quantile(np.concatenate(found), share))) if found and len(x) > 1 else codes.shape[1]


def _ball(r: int) -> np.ndarray:
    """All numbers of sixteen bits with at most r one bits."""
    return np.array([sum(1 << i for i in at) for n in range(min(r, 16) + 1) for at in combinations(range(16), n)], np.uint16)


class Index:
    """One index for each substring: the rows in order of its value, and where each value starts."""

    def __init__(self, codes: np.ndarray):
        self.codes = codes
        self.parts = np.ascontiguousarray(codes).view(">u2").astype(np.uint16)
        self.order = [np.argsort(c, kind="stable").astype(np.int32) for c in self.parts.T]
        self.start = [np.searchsorted(c[o], np.arange(65_537)).astype(np.int32) for c, o in zip(self.parts.T, self.order, strict=True)]

    def probe(self, code: np.ndarray, reach: int) -> np.ndarray:
        """Rows with a substring within ``reach`` flips of the code's."""
        own, ball, found = code.view(">u2").astype(np.uint16), _BALLS[reach], []
        for part, value in enumerate(own):
            lo, hi = self.start[part][ball ^ value], self.start[part][(ball ^ value).astype(np.int32) + 1]
            n = hi - lo
            if total := int(n.sum()):
                found.append(self.order[part][np.repeat(lo - np.cumsum(n) + n, n) + np.arange(total)])
        return np.unique(np.concatenate(found)) if found else np.zeros(0, np.int32)

    def within(self, code: np.ndarray, r: int) -> np.ndarray:
        """Every row with a code within Hamming distance r, by probing, or by comparing all where that is less work."""
        reach = r // self.parts.shape[1]
        if reach < len(_BALLS):
            rows = self.probe(code, reach)
            return rows[hamming(self.codes[rows], code) <= r]
        return np.flatnonzero(hamming(self.codes, code) <= r)

    def nearest(self, code: np.ndarray, r: int, least: int) -> np.ndarray:
        """As ``within``, with the radius widened until at least ``least`` rows are found, if there are so many."""
        away = hamming(self.codes, code)
        if len(away) > least:
            r = max(r, int(np.partition(away, least - 1)[least - 1]))
        else:
            r = int(away.max(initial=0))
        return np.flatnonzero(away <= r)


#: Balls that are probed; larger ones cover too much of a substring's values.
_BALLS = [_ball(r) for r in range(3)]


def _searching(d: int, k: int, first: bool):
    def run(left: pd.DataFrame, right: pd.DataFrame) -> pd.DataFrame:
        right = right.sort_values("vec_id")
        ids, x = right["vec_id"].to_numpy(), np.frombuffer(b"".join(right["v"]), "<f8").reshape(-1, d)
        index, out = Index(np.frombuffer(b"".join(right["code"]), np.uint8).reshape(len(ids), -1)) if len(ids) else None, []
        for q, v, code, r in zip(left["vec_id"], left["v"], left["code"], left["r"], strict=True) if len(ids) else ():
            code = np.frombuffer(code, np.uint8)
            rows = index.within(code, FIRST) if first else index.nearest(code, r, k + 1)
            rows = rows[ids[rows] != q]
            away = np.sqrt(((x[rows] - np.frombuffer(v, "<f8")) ** 2).sum(axis=1))
            chosen = best(ids[rows], away, k)
            out.append(pd.DataFrame({"query_id": q, "vec_id": ids[rows][chosen], "score": away[chosen]}))
        return pd.concat(out) if out else pd.DataFrame({"query_id": np.zeros(0, int), "vec_id": np.zeros(0, int), "score": np.zeros(0)})

    return run


_FOUND = "query_id long, rank int, vec_id long, score double"


def _one_length(ws: Workspace, rows: DataFrame, d: int, total: int, is_query: Column, k: int) -> DataFrame:
    spark = ws.spark
    sample = np.array(rows.orderBy(F.xxhash64("vec_id"), "vec_id").limit(SAMPLE).select("v").toArrow()["v"].combine_chunks().flatten()).reshape(-1, d)
    model = Codes(sample)
    far = radius(model.pack(sample), sample, k)
    shared = spark.sparkContext.broadcast(model)

    def coding(batches):
        for batch in pieces(batches, 8192):
            x = batch.column(1).flatten().to_numpy(zero_copy_only=False).reshape(-1, d)
            codes = shared.value.pack(x)
            yield pa.RecordBatch.from_arrays([batch.column(0), pa.array([v.astype("<f8").tobytes() for v in x], pa.binary()), pa.array([c.tobytes() for c in codes], pa.binary()), batch.column(2)], names=["vec_id", "v", "code", "is_query"])

    coded = ws.keep(rows.select("vec_id", "v", F.coalesce(is_query, F.lit(False)).alias("is_query")).mapInArrow(coding, "vec_id long, v binary, code binary, is_query boolean"), f"coded{d}")
    parts = slices(total, ROWS)

    def searched(queries: DataFrame, n: int, first: bool) -> DataFrame:
        blocks = slices(n, QUERIES)
        data = coded.select("vec_id", "v", "code").withColumn("s", sliced("vec_id", parts)).withColumn("b", F.explode(F.sequence(F.lit(0), F.lit(blocks - 1))))
        asked = queries.withColumn("b", F.pmod(F.hash("vec_id"), F.lit(blocks))).withColumn("s", F.explode(F.sequence(F.lit(0), F.lit(parts - 1))))
        found = asked.groupBy("b", "s").cogroup(data.groupBy("b", "s")).applyInPandas(_searching(d, k, first), "query_id long, vec_id long, score double")
        return merged(found, k, F.col("score").asc())

    queries = coded.where("is_query").select("vec_id", "v", "code")
    near = ws.keep(searched(queries.withColumn("r", F.lit(FIRST)), queries.count(), True), f"near{d}")
    kth = near.where(F.col("rank") == k).select(F.col("query_id").alias("vec_id"), F.col("score").alias("kth"))
    steps = F.array_sort(F.array(*[F.struct(F.lit(float(g)).alias("g"), F.lit(int(m)).alias("m")) for g, m in zip(model.grid, model.most, strict=True)]))
    limit = F.coalesce(F.get(F.filter(steps, lambda x: x["g"] >= F.col("kth")), F.lit(0))["m"], F.lit(far)) if len(model.grid) else F.lit(far)
    limits = ws.keep(queries.join(kth, "vec_id", "left").select("vec_id", "v", "code", F.least(limit, F.lit(far)).alias("r"), "kth"), f"limits{d}")
    sure = F.col("kth").isNotNull() & (F.col("r") <= FIRST)
    open_ = limits.where(~sure).select("vec_id", "v", "code", "r")
    n = open_.count()
    done = near.join(limits.where(sure).select(F.col("vec_id").alias("query_id")), "query_id", "left_semi").select("query_id", "rank", "vec_id", "score")
    return done.unionByName(searched(open_, n, False)) if n else done


def approximate_neighbours(spark: SparkSession, table: DataFrame, is_query: Column, k: int) -> DataFrame:
    """(query_id, rank, vec_id, score): the k nearest found of the rows where ``is_query`` holds (a condition on vec_id)."""
    ws = Workspace(spark, "ann")
    valid = ws.keep(valid_vectors(table, "vec_id", "embedding").where(F.exists("v", lambda x: x != 0)), "valid")
    out = spark.createDataFrame([], _FOUND)
    for rows, d, total in by_length(valid):
        out = out.unionByName(_one_length(ws, rows, d, total, is_query, k))
    return out
