"""Near-duplicate documents: HyperMinHash registers, banding, estimation, exact verification.

A document's sketch has ``REGISTERS`` registers. Register k is the minimum of the k-th
permuted hash over the document's shingles, compressed to its count of leading zeros and
the ten bits after the first one bit. Four registers in a row make a band. Documents that
share a band are candidates; the registers estimate their Jaccard similarity, corrected for
registers that agree by the compression alone; what passes is verified on the full sets.

Hot groups: copies with one word sequence become one representative before anything else.
In a band's bucket each member is first paired with the bucket's smallest member alone, found
by a pre-aggregated minimum, so a bucket gives as many pairs as members. Only buckets that
still hold several components, and more than two members, are looked at again: there those
outside the bucket's largest component are compared with all members, locally, in blocks, and
only pairs of different components that pass the estimate are verified, against an inverted
index of full sets, until their components are one. No pair of different texts that share a
band and reach the threshold is lost. Rows of a hot bucket or of a hot hub are dealt over many
tasks (buckets by a broadcast of the hot ones, of which there are at most a million).

Defined cases: null and empty texts have no shingles, link with nothing and stay; a row
without doc_id links with nothing, has no component and stays; rows that repeat a doc_id are
one document and share its result, and if their texts differ, its text is the smallest of
them; each row keeps its own output row; an empty table gives an empty result; further
columns are ignored.
"""

from __future__ import annotations

import numpy as np
import pyarrow as pa
from pyspark.sql import DataFrame, SparkSession
from pyspark.sql import functions as F

from .common import HOT, Workspace, narrow, pieces, salted_join, sequences, shingle_sets, shingles

REGISTERS, BAND, MANTISSA = 128, 4, 10
#: Five standard deviations of the estimate below the threshold are still verified.
SLACK = 5.0
#: Members of a bucket that one task compares at a time.
BLOCK = 192
#: Rows of blocks that one group of them holds, about.
GROUP = 2048
#: Shingles of full sets that one task compares at a time, on either side.
BLOCK_SHINGLES = 60_000


def _permutations(k: int) -> tuple[np.ndarray, np.ndarray]:
    rng = np.random.default_rng(20260117)
    return rng.integers(0, 2**64, k, dtype=np.uint64), rng.integers(0, 2**63, k, dtype=np.uint64) * np.uint64(2) + np.uint64(1)


def compress(low: np.ndarray) -> np.ndarray:
    """Leading zeros (at most 53) in the high six bits, the next ten bits below."""
    length = np.maximum(np.frexp((low >> np.uint64(11)).astype(np.float64))[1] + 11, 11)
    zeros = (64 - length).astype(np.uint64)
    return ((zeros << np.uint64(MANTISSA)) | ((low << (zeros + np.uint64(1))) >> np.uint64(64 - MANTISSA))).astype(np.uint16)


def registers(sets: list[np.ndarray], k: int = REGISTERS) -> np.ndarray:
    """(len(sets), k) compressed registers; those of an empty set are all zero."""
    flip, odd = _permutations(k)
    low = np.zeros((len(sets), k), np.uint64)
    with np.errstate(over="ignore"):
        for i, s in enumerate(sets):
            if len(s):
                low[i] = np.iinfo(np.uint64).max
                for at in range(0, len(s), 512):
                    np.minimum(low[i], ((s[at : at + 512, None] ^ flip) * odd).min(axis=0), out=low[i])
        return compress(low)


def expected_collisions(n: np.ndarray, m: np.ndarray) -> np.ndarray:
    """Chance that registers of disjoint sets of n and m elements agree.

    With minima near 2**-z the cell of zeros z and one mantissa has the mass
    exp(-n a) - exp(-n b) between its edges a and b; summed over z and mantissas.
    """
    n, m = np.asarray(n, np.float64)[..., None, None], np.asarray(m, np.float64)[..., None, None]
    z, f = np.arange(1, 41)[:, None], np.arange(0, 2**MANTISSA, 16)[None, :]  # every 16th mantissa, times 16
    a, b = np.ldexp(1 + f / 2**MANTISSA, -z), np.ldexp(1 + (f + 1) / 2**MANTISSA, -z)
    mass = lambda c: np.exp(-c * a) - np.exp(-c * b)
    return 16 * (mass(n) * mass(m)).sum(axis=(-2, -1))


_EC: dict[tuple[int, int], float] = {}


def estimate(same: np.ndarray, n: np.ndarray, m: np.ndarray, k: int = REGISTERS) -> np.ndarray:
    """Jaccard similarity from the share of equal registers, corrected for chance collisions."""
    ec = np.empty(len(same))
    for i, key in enumerate(zip(np.log2(np.maximum(n, 1)).astype(int).tolist(), np.log2(np.maximum(m, 1)).astype(int).tolist(), strict=True)):
        if key not in _EC:
            _EC[key] = float(expected_collisions(2.0 ** key[0], 2.0 ** key[1]))
        ec[i] = _EC[key]
    return np.clip((same / k - ec) / (1 - ec), 0, 1)


def _floor(threshold: float) -> float:
    return max(0.0, threshold - SLACK * (threshold * (1 - threshold) / REGISTERS) ** 0.5)


def _sketch(n: int):
    import hashlib

    def run(batches):
        for batch in pieces(batches):
            offsets, h = sequences(batch.column(1))
            sets = shingles(offsets, h, n)
            prints = [hashlib.md5(h[a:b].tobytes()).digest() if b > a else None for a, b in zip(offsets[:-1], offsets[1:], strict=True)]
            regs = registers(sets).astype("<u2")
            yield pa.RecordBatch.from_arrays([batch.column(0), pa.array([len(s) for s in sets], pa.int64()), pa.array(prints, pa.binary()), pa.array([r.tobytes() if len(s) else None for r, s in zip(regs, sets, strict=True)], pa.binary())], names=["doc_id", "n_shingles", "print", "regs"])

    return run


def _estimated(floor: float, percent: int):
    def run(batches):
        for batch in pieces(batches, 20_000):
            keep = np.zeros(batch.num_rows, bool)
            if batch.num_rows:
                a, b = (np.frombuffer(b"".join(batch.column(i).to_pylist()), "<u2").reshape(-1, REGISTERS) for i in (2, 3))
                n, m = (batch.column(i).to_numpy() for i in (4, 5))
                keep = estimate((a == b).sum(axis=1), n, m) >= floor
                keep &= 100 * np.minimum(n, m) >= percent * np.maximum(n, m)  # else the sizes alone rule the link out
            yield pa.RecordBatch.from_arrays([batch.column(0).filter(pa.array(keep)), batch.column(1).filter(pa.array(keep))], names=["a", "b"])

    return run


def _verified(n: int, percent: int):
    def run(batches):
        for batch in pieces(batches, 500):
            left, right = batch.column(2).dictionary_encode(), shingle_sets(batch.column(3), n)
            sets, which, keep = shingle_sets(left.dictionary, n), left.indices.to_pylist(), []
            for i, y in zip(which, right, strict=True):
                both = len(np.intersect1d(sets[i], y, assume_unique=True))
                keep.append(100 * both >= percent * (len(sets[i]) + len(y) - both))
            keep = pa.array(keep, pa.bool_())
            yield pa.RecordBatch.from_arrays([batch.column(0).filter(keep), batch.column(1).filter(keep)], names=["a", "b"])

    return run


_BLOCK_KEY = ["band", "bits", "p", "q"]


def _grouped(rows: DataFrame, groups: int):
    """Blocks put together by a hash, as most are small and a group of its own costs more than its rows."""
    return rows.withColumn("g", F.pmod(F.xxhash64(*_BLOCK_KEY), F.lit(max(1, groups))).cast("int")).groupBy("g")


def _involved(floor: float):
    """Rows of a bucket's block of outsiders and of one of its blocks of members that may link across components.

    A pair counts in the first band that its documents share, so that each is looked at in
    one bucket only; one row a document leaves, however many partners it has.
    """

    def run(frame):
        regs = np.frombuffer(b"".join(frame["regs"]), "<u2").reshape(-1, REGISTERS)
        comp, n, left = (frame[c].to_numpy() for c in ("comp", "n_shingles", "left"))
        hit = np.zeros(len(frame), bool)
        for key, at in frame.groupby(_BLOCK_KEY, sort=False).indices.items():
            right, mine = at[~left[at]], at[left[at]]
            for i in mine:
                j = right[comp[right] != comp[i]]
                if len(j):
                    same = regs[j] == regs[i]
                    share = same.sum(axis=1)
                    some = np.flatnonzero(share >= floor * REGISTERS)  # the correction only lowers an estimate
                    if len(some):
                        j, same, share = j[some], same[some], share[some]
                        first = same.reshape(len(j), REGISTERS // BAND, BAND).all(axis=2).argmax(axis=1) == key[0]
                        near = j[first & (estimate(share, np.full(len(j), n[i]), n[j]) >= floor)]
                        hit[near] = True
                        hit[i] |= len(near) > 0
        return frame.loc[hit, ["band", "bits", "rep", "comp", "n_shingles", "outside"]]

    return run


def _linked(words: int, percent: int):
    """Links across components among the full sets of a block of outsiders and a block of members.

    The outsiders' sets are inverted, so a member meets only those it shares shingles with.
    Once a link joins two components no further link between them is given: at most one a row.
    """

    def block(text, ids, comp, left, out) -> None:
        mine, others = np.flatnonzero(left), np.flatnonzero(~left)
        sets = shingle_sets(pa.array(text[mine], pa.string()), words)
        sizes = np.array([len(x) for x in sets], np.int64)
        every, owner = np.concatenate([*sets, np.zeros(0, np.uint64)]), np.repeat(np.arange(len(sets)), sizes)
        order = np.argsort(every, kind="stable")
        every, owner = every[order], owner[order]
        for at in range(0, len(others), 64):
            them = others[at : at + 64]
            for j, y in zip(them, shingle_sets(pa.array(text[them], pa.string()), words), strict=True):
                lo = np.searchsorted(every, y, "left")
                n = np.searchsorted(every, y, "right") - lo
                met = owner[np.repeat(lo - np.cumsum(n) + n, n) + np.arange(n.sum())]
                both = np.bincount(met, minlength=len(mine))
                for i in mine[np.flatnonzero((both > 0) & (100 * both >= percent * (sizes + len(y) - both)))]:
                    if comp[j] != comp[i]:
                        out.append((min(ids[i], ids[j]), max(ids[i], ids[j])))
                        comp[comp == max(comp[i], comp[j])] = min(comp[i], comp[j])

    def run(frame):
        import pandas as pd

        text, ids, comp, left = (frame[c].to_numpy() for c in ("text", "rep", "comp", "left"))
        out: list = []
        for at in frame.groupby(_BLOCK_KEY, sort=False).indices.values():
            block(text[at], ids[at], comp[at].copy(), left[at], out)
        return pd.DataFrame(out, columns=["a", "b"], dtype="int64")

    return run


def components(ws: Workspace, edges: DataFrame, name: str) -> DataFrame:
    """(v, comp) for each vertex of ``edges`` (a, b): the smallest vertex of its component.

    Each round sends a vertex to its smallest neighbour and contracts the edges; the
    minimum is aggregated before the shuffle, so a hub costs no more than others.
    """
    edges, mapping, at = ws.keep(edges.select("a", "b").distinct(), f"{name}-e0"), None, 0
    while not edges.isEmpty():
        both = edges.unionAll(edges.select(F.col("b").alias("a"), F.col("a").alias("b")))
        down = ws.keep(both.groupBy(F.col("a").alias("v")).agg(F.least("v", F.min("b")).alias("to")), f"{name}-m{at}")
        new = edges.join(down.toDF("a", "ta"), "a").join(down.toDF("b", "tb"), "b").where("ta <> tb").select(F.least("ta", "tb").alias("a"), F.greatest("ta", "tb").alias("b")).distinct()
        if mapping is None:
            mapping = down.toDF("v", "comp")
        else:
            mapping = ws.keep(mapping.join(down.toDF("comp", "to"), "comp", "left").select("v", F.coalesce("to", "comp").alias("comp")), f"{name}-c{at}")
        edges, at = ws.keep(new, f"{name}-e{at + 1}"), at + 1
    return edges.select(F.col("a").alias("v"), F.col("b").alias("comp")) if mapping is None else mapping


def _dealt(rows: DataFrame, per: int, weight: str | None, any_hot: bool) -> DataFrame:
    """Rows (band, bits, rep, comp, outside, …) to every pair of a block of outsiders and a block of members of their bucket.

    A block holds about ``per`` rows, or rows of about that ``weight``. A bucket of n members with m
    outside its largest component is copied m n / per times, not n n / per.
    """
    size = F.lit(1) if weight is None else F.col(weight)
    blocks = lambda x: F.ceil(F.coalesce(F.sum(x), F.lit(0)) / per).cast("int")
    parts = rows.groupBy("band", "bits").agg(F.greatest(blocks(size), F.lit(1)).alias("all"), F.greatest(blocks(F.when(F.col("outside"), size)), F.lit(1)).alias("out"))
    rows = salted_join(rows, parts, ["band", "bits"], "rep") if any_hot else rows.join(parts, ["band", "bits"])
    block = lambda n: F.pmod(F.xxhash64("rep", F.lit(1)), F.col(n)).cast("int")
    each = lambda n: F.explode(F.sequence(F.lit(0), F.col(n) - 1))
    left = rows.where("outside").withColumn("left", F.lit(True)).withColumn("p", block("out")).withColumn("q", each("all"))
    right = rows.withColumn("left", F.lit(False)).withColumn("q", block("all")).withColumn("p", each("out"))
    return left.unionByName(right).drop("all", "out")


def near_duplicates(spark: SparkSession, docs: DataFrame, *, words: int = 5, percent: int = 75) -> DataFrame:
    """(doc_id, n_shingles, component_id, kept) for each row of ``docs`` (doc_id, text).

    Links: 100 * intersection >= ``percent`` * union of the ``words``-word shingle sets.
    """
    ws, floor = Workspace(spark, "near-dedup"), _floor(percent / 100)
    rows = docs.select(F.col("doc_id").cast("long").alias("doc_id"), F.col("text").cast("string").alias("text"))
    schema = "doc_id long, n_shingles long, print binary, regs binary"
    docs = rows.where("doc_id is not null")
    sketch = read_rows = ws.keep(rows.mapInArrow(_sketch(words), schema), "sketch")
    sketch = sketch.where("doc_id is not null")
    told = F.coalesce("print", F.lit(b""))
    twice = ws.keep(sketch.groupBy("doc_id").agg(F.min(told).alias("x"), F.max(told).alias("y")).where("x <> y").select("doc_id"), "conflicts")
    if not twice.isEmpty():  # one text for each doc_id: the smallest of its texts
        side = narrow(spark, twice)
        one = ws.keep(docs.join(side, "doc_id", "left_semi").groupBy("doc_id").agg(F.min("text").alias("text")), "resolved")
        docs = docs.join(side, "doc_id", "left_anti").unionByName(one)
        sketch = ws.keep(sketch.join(side, "doc_id", "left_anti").unionByName(one.mapInArrow(_sketch(words), schema)), "sketch-one")

    full = sketch.where("print is not null")
    classes = ws.keep(full.groupBy("print").agg(F.min("doc_id").alias("rep")), "classes")
    reps = full.join(classes.withColumnRenamed("print", "of"), [F.col("print") == F.col("of"), F.col("doc_id") == F.col("rep")]).select("rep", "n_shingles", "regs").dropDuplicates(["rep"])
    reps = ws.keep(reps, "reps")

    band = 2 * BAND
    keys = reps.select("rep", F.posexplode(F.array(*[F.substring("regs", 1 + band * j, band) for j in range(REGISTERS // BAND)])).alias("band", "bits"))
    buckets = ws.keep(keys.groupBy("band", "bits").agg(F.min("rep").alias("hub"), F.count(F.lit(1)).alias("n")).where("n > 1"), "buckets")
    least = max(HOT, reps.count() * (REGISTERS // BAND) // 1_000_000)  # so at most a million buckets are hot
    hot = F.broadcast(buckets.where(F.col("n") > least))
    any_hot = not hot.isEmpty()  # without hot buckets no key below has many rows, and plain joins give the same
    if any_hot:
        members = keys.join(hot.select("band", "bits"), ["band", "bits"], "left_anti").join(buckets.where(F.col("n") <= least), ["band", "bits"]).unionByName(keys.join(hot, ["band", "bits"]))
    else:
        members = keys.join(buckets, ["band", "bits"])
    members = ws.keep(members.select("band", "bits", "rep", "hub", "n"), "members")

    def texts_of(ids: DataFrame, name: str) -> DataFrame:
        wanted = ws.keep(ids.distinct(), f"{name}-ids")
        return ws.keep(docs.join(narrow(spark, wanted), "doc_id", "left_semi").dropDuplicates(["doc_id"]), f"{name}-texts")

    def joined(pairs: DataFrame, hubs: DataFrame) -> DataFrame:
        return salted_join(pairs, hubs, ["a"], "b") if any_hot else pairs.join(hubs, "a")

    def estimated(pairs: DataFrame) -> DataFrame:
        pairs = ws.keep(pairs, "stars") if any_hot else pairs
        a, b = reps.toDF("a", "n_a", "regs_a"), reps.toDF("b", "n_b", "regs_b")
        return joined(pairs, a).join(b, "b").select("a", "b", "regs_a", "regs_b", "n_a", "n_b").mapInArrow(_estimated(floor, percent), "a long, b long")

    stars = members.where("rep <> hub").select(F.col("hub").alias("a"), F.col("rep").alias("b")).distinct()
    pairs = ws.keep(estimated(stars), "star-pairs")
    texts = texts_of(pairs.select(F.col("a").alias("doc_id")).unionAll(pairs.select("b")), "star")
    a, b = texts.toDF("a", "text_a"), texts.toDF("b", "text_b")
    verified = joined(pairs, a).join(b, "b").select("a", "b", "text_a", "text_b").mapInArrow(_verified(words, percent), "a long, b long")
    links = ws.keep(verified, "star-links")
    found = components(ws, links, "first")

    several = members.where("n > 2").join(found.toDF("rep", "comp"), "rep", "left").withColumn("comp", F.coalesce("comp", "rep"))
    per = several.groupBy("band", "bits", "comp").agg(F.count(F.lit(1)).alias("k"))
    mixed = per.groupBy("band", "bits").agg(F.count(F.lit(1)).alias("comps"), F.max(F.struct("k", "comp")).alias("most")).where("comps > 1").select("band", "bits", F.col("most.comp").alias("main"))
    mixed = ws.keep(mixed, "mixed")
    if not mixed.isEmpty():
        several = several.select("band", "bits", "rep", "comp")
        several = salted_join(ws.keep(several, "several"), mixed, ["band", "bits"], "rep") if any_hot else several.join(mixed, ["band", "bits"])
        rest = several.withColumn("outside", F.col("comp") != F.col("main")).drop("main")
        rest = ws.keep(rest.join(reps, "rep").select("band", "bits", "rep", "comp", "outside", "n_shingles", "regs"), "rest")
        involved = _grouped(_dealt(rest, BLOCK, None, any_hot), rest.count() // GROUP).applyInPandas(_involved(floor), "band int, bits binary, rep long, comp long, n_shingles long, outside boolean")
        involved = ws.keep(involved.distinct(), "involved")
        texts = texts_of(involved.select(F.col("rep").alias("doc_id")), "involved")
        held = involved.agg(F.sum("n_shingles")).first()[0] or 0
        dealt = _dealt(involved, BLOCK_SHINGLES, "n_shingles", any_hot).select("band", "bits", "p", "q", "left", "rep", "comp").join(texts.toDF("rep", "text"), "rep")
        links = ws.keep(links.unionAll(_grouped(dealt, held // BLOCK_SHINGLES).applyInPandas(_linked(words, percent), "a long, b long").distinct()), "links")
        found = components(ws, links, "second")

    ws.drop("reps", "buckets", "members", "stars", "star-pairs", "star-ids", "star-texts", "mixed", "several", "rest", "involved", "involved-ids", "involved-texts")
    class_of = classes.join(found.toDF("rep", "comp"), "rep", "left").select("print", F.coalesce("comp", "rep").alias("comp"))
    # the result reads the sketch, the classes and the components
    done = sketch.select("doc_id", "n_shingles", "print").join(class_of, "print", "left").select("doc_id", "n_shingles", F.coalesce("comp", "doc_id").alias("component_id"))
    if sketch is not read_rows and not twice.isEmpty():
        one = done.join(narrow(spark, twice), "doc_id", "left_semi")
        again = read_rows.join(narrow(spark, twice), "doc_id", "left_semi").select("doc_id").join(one, "doc_id")
        done = done.join(narrow(spark, twice), "doc_id", "left_anti").unionByName(again)
    done = done.unionByName(read_rows.where("doc_id is null").select("doc_id", "n_shingles", F.lit(None).cast("long").alias("component_id")))
    return done.select("doc_id", "n_shingles", "component_id", F.coalesce(F.col("doc_id") == F.col("component_id"), F.lit(True)).alias("kept"))
