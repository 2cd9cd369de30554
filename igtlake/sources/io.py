"""Readers and writers. Every path goes through Spark, so any store that it reads will do."""

from __future__ import annotations

from pyspark.sql import DataFrame, SparkSession
from pyspark.sql import functions as F
from pyspark.sql import types as T

TABLES = "region nation customer supplier part orders lineitem events documents embeddings pages benchmark labels conversations".split()


def load(spark: SparkSession, sf_dir: str, table: str) -> DataFrame:
    """A given table; projections and filters on it reach the Parquet scan."""
    return spark.read.parquet(f"{sf_dir}/{table}.parquet")


def spread(df: DataFrame, key: str) -> DataFrame:
    """Rows dealt by ``key`` over all cores if the input has too few splits to keep them busy; large inputs stay as read.

    Dealing writes all rows to disk once more, so few splits are counted first: they stay as
    read, too, if none holds more than two cores' share of the rows.
    """
    cores = df.sparkSession.sparkContext.defaultParallelism
    if df.isStreaming or df.rdd.getNumPartitions() >= 2 * cores:
        return df
    most, total = df.groupBy(F.spark_partition_id()).count().agg(F.max("count"), F.sum("count")).first()
    return df if cores * (most or 0) <= 2 * (total or 0) else df.repartition(2 * cores, key)


def register_views(spark: SparkSession, sf_dir: str, names=TABLES) -> None:
    for name in names:
        load(spark, sf_dir, name).createOrReplaceTempView(name)


def read_tex(spark: SparkSession, path: str) -> DataFrame:
    """(book, path, content) of the TeX files under ``path``, one row a file; the folder above a file is its book."""
    files = spark.read.option("recursiveFileLookup", "true").option("pathGlobFilter", "*.tex").text(path, wholetext=True)
    where = F.col("_metadata.file_path")
    return files.select(F.element_at(F.split(where, "/"), -2).alias("book"), where.alias("path"), F.col("value").alias("content"))


def write_json(df: DataFrame, path: str) -> None:
    df.write.mode("overwrite").json(path)


def read_json(spark: SparkSession, path: str, schema: T.StructType) -> DataFrame:
    """With the declared schema; lines that don't parse have all columns null and stay in ``_corrupt``."""
    full = T.StructType([*schema.fields, T.StructField("_corrupt", T.StringType())])
    return spark.read.schema(full).option("columnNameOfCorruptRecord", "_corrupt").option("mode", "PERMISSIVE").json(path)


def write_csv(df: DataFrame, path: str) -> None:
    df.write.mode("overwrite").option("header", "true").option("escape", '"').option("quoteAll", "true").csv(path)


def read_csv(spark: SparkSession, path: str, schema: T.StructType | str) -> DataFrame:
    return spark.read.schema(schema).option("header", "true").option("escape", '"').option("multiLine", "true").csv(path)


def write_text(df: DataFrame, path: str, by: str | None = None) -> None:
    """One string column as lines, in folders by ``by`` if given."""
    writer = df.write.mode("overwrite")
    (writer.partitionBy(by) if by else writer).text(path)


def write_orc(df: DataFrame, path: str) -> None:
    df.write.mode("overwrite").orc(path)


def write_snapshot(df: DataFrame, path: str, *, version: str, buckets: int = 64, key: str = "book", within: str = "utt_id") -> None:
    """Partitioned by a hash of the book and sorted by ID, so that a lookup prunes files, then row groups.

    The shuffle key holds the ID's hash as well: one giant book is spread over ``buckets``
    write tasks and still lies in one folder.
    """
    out = df.withColumn("version", F.lit(version)).withColumn("bucket", F.pmod(F.xxhash64(key), F.lit(buckets)))
    out.repartition(F.col("bucket"), F.pmod(F.xxhash64(within), F.lit(8))).sortWithinPartitions("bucket", key, within).write.mode("overwrite").partitionBy("version", "bucket").option("parquet.bloom.filter.enabled#utt_id", "true").parquet(path)


def sql_dump(df: DataFrame, name: str) -> tuple[str, DataFrame]:
    """DDL text for a local database, and the rows as INSERT statements."""
    kinds = {"bigint": "INTEGER", "int": "INTEGER", "double": "REAL", "boolean": "INTEGER"}
    columns = ", ".join(f"{c} {kinds.get(t, 'TEXT')}" for c, t in df.dtypes)
    quoted = [F.coalesce(F.concat(F.lit("'"), F.replace(F.col(c).cast("string"), F.lit("'"), F.lit("''")), F.lit("'")), F.lit("NULL")) for c in df.columns]
    rows = df.select(F.concat(F.lit(f"INSERT INTO {name} VALUES ("), F.concat_ws(", ", *quoted), F.lit(");")).alias("statement"))
    return f"CREATE TABLE {name} ({columns});", rows
