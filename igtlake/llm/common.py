"""What the operators share: tables in the shared folder, word shingles, bounded broadcasts."""

from __future__ import annotations

import tempfile
import uuid

import numpy as np
import pyarrow as pa
import pyarrow.compute as pc
import xxhash
from pyspark.sql import DataFrame, SparkSession
from pyspark.sql import functions as F

#: A side of a join is broadcast by hint only when it has at most this many narrow rows (about 64 MB).
BROADCAST_ROWS = 2_000_000
#: A key with more rows than this may be dealt over several tasks.
HOT = 256
#: An Arrow batch, at most.
BATCH_BYTES = 1 << 23
#: Text that a Python worker handles at a time, about.
PIECE_BYTES = 1 << 22

#: Odd multipliers and seeds of the 64-bit mixers below.
_MIX_A = np.uint64(0xBF58476D1CE4E5B9)
_MIX_B = np.uint64(0x94D049BB133111EB)
_STEP = np.uint64(0x9E3779B97F4A7C15)


def shared_dir(spark: SparkSession) -> str:
    """The folder that driver and executors share, from ``spark.checkpoint.dir``.

    Where the setting is missing (tests, local mode) a temporary folder of this machine
    serves, as driver and executors are then one process.
    """
    found = spark.conf.get("spark.checkpoint.dir", None) or spark.sparkContext.getConf().get("spark.checkpoint.dir")
    if found:
        return found.rstrip("/")
    if not spark.sparkContext.master.startswith("local"):
        raise RuntimeError("spark.checkpoint.dir must name a folder that driver and executors share")
    global _LOCAL
    _LOCAL = _LOCAL or tempfile.mkdtemp(prefix="igtlake-")
    return f"file://{_LOCAL}"


_LOCAL = ""


def small_batches(spark: SparkSession) -> None:
    """Arrow batches of at most ``BATCH_BYTES`` to and from Python workers, where the session allows larger ones.

    By rows alone a batch of long texts would take many times the memory, in the JVM and again in the worker.
    """
    key = "spark.sql.execution.arrow.maxBytesPerBatch"
    now = spark.conf.get(key)  # with a default given, an unset key would hide the one that holds
    if spark._jvm.org.apache.spark.network.util.JavaUtils.byteStringAsBytes(now) > BATCH_BYTES:
        spark.conf.set(key, f"{BATCH_BYTES}b")


class Workspace:
    """Tables of one run in the shared folder: each cuts the lineage and survives lost executors."""

    def __init__(self, spark: SparkSession, name: str):
        small_batches(spark)
        self.spark, self.root = spark, f"{shared_dir(spark)}/{name}-{uuid.uuid4().hex}"

    def keep(self, df: DataFrame, name: str) -> DataFrame:
        """Write ``df`` and give the written table."""
        path = f"{self.root}/{name}"
        df.write.mode("overwrite").parquet(path)
        return self.spark.read.schema(df.schema).parquet(path)

    def drop(self, *names: str) -> None:
        """Delete tables that nothing reads any more."""
        for name in names:
            path = self.spark._jvm.org.apache.hadoop.fs.Path(f"{self.root}/{name}")
            path.getFileSystem(self.spark._jsc.hadoopConfiguration()).delete(path, True)


def mix(x: np.ndarray) -> np.ndarray:
    """A 64-bit finaliser, so that sums of products spread over all bits."""
    x = (x ^ (x >> np.uint64(30))) * _MIX_A
    x = (x ^ (x >> np.uint64(27))) * _MIX_B
    return x ^ (x >> np.uint64(31))


def words_of(texts: pa.Array) -> tuple[np.ndarray, pa.Array]:
    """Offsets (rows + 1) and the flat words of each text; a null or blank text has none.

    A-Z are lower-cased; words are runs of anything but space and U+0009 to U+000D.
    """
    trimmed = pc.ascii_trim_whitespace(pc.ascii_lower(pc.fill_null(texts, "")))
    lists = pc.ascii_split_whitespace(trimmed)
    sizes = np.where(pc.equal(pc.binary_length(trimmed), 0).to_numpy(zero_copy_only=False), 0, pc.list_value_length(lists).to_numpy(zero_copy_only=False))
    flat = lists.flatten()
    if (sizes == 0).any():  # a blank text is split into one empty word
        flat = flat.filter(pc.greater(pc.binary_length(flat), 0))
    return np.concatenate([[0], np.cumsum(sizes)]).astype(np.int64), flat


def word_hashes(flat: pa.Array) -> np.ndarray:
    """A 64-bit hash of each word; each distinct word of the batch is hashed once."""
    coded = flat.dictionary_encode()
    distinct = coded.dictionary.cast(pa.binary()).to_pylist()
    of = np.fromiter((xxhash.xxh64_intdigest(w) for w in distinct), dtype=np.uint64, count=len(distinct))
    return of[coded.indices.to_numpy(zero_copy_only=False)] if len(distinct) else np.zeros(0, np.uint64)


def sequences(texts: pa.Array) -> tuple[np.ndarray, np.ndarray]:
    """Offsets (rows + 1) and the 64-bit hashes of each text's words in order."""
    offsets, flat = words_of(texts)
    return offsets, word_hashes(flat)


def shingle_sets(texts: pa.Array, n: int = 5) -> list[np.ndarray]:
    """Each text's sorted distinct ``n``-word shingles as 64-bit hashes."""
    return shingles(*sequences(texts), n)


def shingles(offsets: np.ndarray, h: np.ndarray, n: int = 5) -> list[np.ndarray]:
    """The same from word hashes; under ``n`` words the sequence is one shingle, without words none."""
    with np.errstate(over="ignore"):
        total = np.zeros(max(len(h) - n + 1, 0), np.uint64)
        for i in range(n if len(total) else 0):
            total = mix((total + h[i : len(h) - n + 1 + i]) * _STEP)
        out = []
        for a, b in zip(offsets[:-1], offsets[1:], strict=True):
            if b - a >= n:
                out.append(np.unique(total[a : b - n + 1]))
            elif b > a:
                x = np.array([b - a], np.uint64)  # another start than that of full shingles
                for i in range(a, b):
                    x = mix((x + h[i]) * _STEP)
                out.append(x)
            else:
                out.append(np.zeros(0, np.uint64))
    return out


def narrow(spark: SparkSession, side: DataFrame, rows: int = BROADCAST_ROWS) -> DataFrame:
    """``side`` with a broadcast hint if it has at most ``rows`` rows; else as it is, for a shuffled join.

    ``side`` must be a written table or cheap to count.
    """
    return F.broadcast(side) if side.count() <= rows else side


def pieces(batches, rows: int = 1000, size: int = PIECE_BYTES):
    """Arrow batches cut into pieces of at most ``rows`` rows and about ``size`` bytes of text (a longer row stands alone).

    So what Python holds at a time follows neither the number of rows nor how long they are; freed memory goes back.
    """
    for batch in batches:
        held = np.zeros(batch.num_rows, np.int64)
        for column in batch.columns:
            if pa.types.is_string(column.type) or pa.types.is_binary(column.type):
                held += pc.fill_null(pc.binary_length(column), 0).to_numpy(zero_copy_only=False)
        ends, at = np.cumsum(held), 0
        while at < batch.num_rows:
            before = ends[at - 1] if at else 0
            to = min(at + rows, max(at + 1, int(np.searchsorted(ends, before + size, "right"))))
            yield batch.slice(at, to - at)
            at = to
        pa.default_memory_pool().release_unused()


def hot_keys(big: DataFrame, *keys: str) -> DataFrame:
    """(*keys, parts) of the keys with many rows, and into how many parts to cut each; broadcast.

    A key is hot above ``HOT`` rows and above a millionth of all rows, so there are at most a
    million of them, however large ``big`` is. ``big`` must be a written table or cheap to read.
    """
    counted = big.groupBy(*keys).agg(F.count(F.lit(1)).alias("rows")).where(F.col("rows") > HOT)
    least = max(HOT, big.count() // 1_000_000)
    return F.broadcast(counted.where(F.col("rows") > least).select(*keys, F.ceil(F.col("rows") / least).cast("int").alias("parts")))


def salted_join(big: DataFrame, small: DataFrame, keys: list[str], other: str) -> DataFrame:
    """Inner join in which a hot key's rows of ``big`` are dealt by ``other`` over many tasks, with a copy of its rows of ``small`` in each."""
    hot = hot_keys(big, *keys)
    parts = F.coalesce("parts", F.lit(1))
    left = big.join(hot, keys, "left").withColumn("salt", F.pmod(F.xxhash64(other), parts).cast("int")).drop("parts")
    right = small.join(hot, keys, "left").withColumn("salt", F.explode(F.sequence(F.lit(0), parts - 1))).drop("parts")
    return left.join(right, [*keys, "salt"]).drop("salt")
