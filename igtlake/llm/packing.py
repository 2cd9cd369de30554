"""Conflict-constrained best-fit packing of documents into bins of fixed capacity.

Longest items first, each goes into the bin it fills best among those that hold no document
of its source and none of its duplicate cluster. Bins are ordered by residual capacity and
carry a bitmap of sources and one of clusters; from the first bin that is large enough the
search goes on to the next residual until a compatible bin is found; else a bin is opened.
A document longer than a bin is cut: whole pieces have bins of their own, the rest is an item.

Items are dealt into shards by a hash, about ``SHARD`` each, so a source or cluster with a
third of all rows is spread over all shards and no shard grows with the input. The search for
a bin is that of the shard; what that costs in bins is in the README. Pieces that fill a bin
never enter a shard. Texts are read once: their sizes and clusters are written and read again.

Defined cases: null and empty texts have no tokens and get no bin (bin_id null); a null
source or cluster conflicts with nothing; repeated rows are items each; an empty table gives
an empty result; further columns of the documents are ignored.
"""

from __future__ import annotations

from bisect import bisect_left, insort

import numpy as np
import pandas as pd
import pyarrow as pa
import xxhash
from pyspark.sql import Column, DataFrame, SparkSession
from pyspark.sql import functions as F

from .common import Workspace, pieces, sequences

CAPACITY, SHARD = 2048, 2000


def _measured(batches):
    """Words of each text, and one value for texts of the same words in any case of A-Z (null without words)."""
    for batch in pieces(batches):
        offsets, h = sequences(batch.column(0))
        prints = [xxhash.xxh128_hexdigest(h[a:b].tobytes()) if b > a else None for a, b in zip(offsets[:-1], offsets[1:], strict=True)]
        yield pa.RecordBatch.from_arrays([*batch.columns[1:], pa.array(np.diff(offsets)), pa.array(prints, pa.string())], names=[*batch.schema.names[1:], "words", "same"])


def best_fit(sizes: list[int], sources: list, clusters: list, capacity: int) -> list[tuple[int, int]]:
    """(bin, offset) of each item; longest first, ties in the order given."""
    bits: dict = {}
    bit = lambda kind, x: 0 if x is None else 1 << bits.setdefault((kind, x), len(bits))
    out = [(-1, -1)] * len(sizes)
    ordered: list[tuple[int, int]] = []  # (residual, bin)
    held: list[int] = []
    for i in sorted(range(len(sizes)), key=lambda i: -sizes[i]):
        mine = bit("s", sources[i]) | bit("c", clusters[i])
        at = bisect_left(ordered, (sizes[i], -1))
        while at < len(ordered) and held[ordered[at][1]] & mine:
            at += 1
        if at == len(ordered):
            residual, chosen = capacity, len(held)
            held.append(0)
        else:
            residual, chosen = ordered.pop(at)
        held[chosen] |= mine
        out[i] = (chosen, capacity - residual)
        insort(ordered, (residual - sizes[i], chosen))
    return out


def _shard(capacity: int):
    def run(frame: pd.DataFrame) -> pd.DataFrame:
        frame = frame.sort_values(["n_tokens", "doc_id", "cluster"], ascending=[False, True, True])
        plain = lambda c: [None if pd.isna(x) else x for x in frame[c]]
        found = best_fit(frame["n_tokens"].tolist(), plain("source"), plain("cluster"), capacity)
        shard = int(frame["shard"].iloc[0])
        frame["bin_id"] = [f"{shard}-{b}" for b, _ in found]
        frame["offset"] = [o for _, o in found]
        return frame[["doc_id", "piece", "n_tokens", "bin_id", "offset"]]

    return run


def pack(spark: SparkSession, docs: DataFrame, *, capacity: int = CAPACITY, tokens: Column | None = None, source: Column | None = None, cluster: Column | None = None) -> DataFrame:
    """(doc_id, piece, n_tokens, bin_id, offset): where each piece of each document lies.

    ``tokens``, ``source`` and ``cluster`` are expressions over ``docs``; without them words
    are counted, and the column source and the same words are what conflicts. Near copies
    conflict where ``cluster`` names their group.
    """
    ws = Workspace(spark, "packing")
    given = docs.select(F.col("text").cast("string").alias("text"), F.col("doc_id").cast("long").alias("doc_id"), (F.lit(0) if tokens is None else tokens).cast("long").alias("total"), (F.col("source") if source is None else source).cast("string").alias("source"), (F.lit(None) if cluster is None else cluster).cast("string").alias("cluster"))
    if tokens is None or cluster is None:
        rows = given.mapInArrow(_measured, "doc_id long, total long, source string, cluster string, words long, same string")
        rows = rows.select("doc_id", F.col("words" if tokens is None else "total").alias("total"), "source", F.col("same" if cluster is None else "cluster").alias("cluster"))
    else:
        rows = given.drop("text")
    rows = ws.keep(rows, "rows")
    one = F.explode(F.sequence(F.lit(0).cast("long"), F.greatest(F.ceil(F.col("total") / capacity) - 1, F.lit(0)).cast("long")))
    items = rows.withColumn("piece", one).withColumn("n_tokens", F.least(F.lit(capacity).cast("long"), F.col("total") - F.col("piece") * capacity))
    n = rows.agg(F.count_if((F.col("total") > 0) & (F.col("total") % capacity != 0))).first()[0]
    shards = max(1, -(-n // SHARD))
    part = (F.col("n_tokens") > 0) & (F.col("n_tokens") < capacity)
    dealt = items.where(part).withColumn("shard", F.pmod(F.xxhash64("doc_id", "cluster"), F.lit(shards)))
    packed = dealt.groupBy("shard").applyInPandas(_shard(capacity), "doc_id long, piece long, n_tokens long, bin_id string, offset long")
    full = F.col("n_tokens") == capacity
    alone = items.where(~F.coalesce(part, F.lit(False))).select("doc_id", "piece", F.coalesce("n_tokens", F.lit(0)).alias("n_tokens"), F.when(full, F.concat(F.lit("full-"), "doc_id", F.lit("-"), "piece")).alias("bin_id"), F.when(full, F.lit(0).cast("long")).alias("offset"))
    return packed.unionByName(alone)
