"""Harvest: sweep of catalogue IDs, listed and unlisted books, inventory of files."""

from __future__ import annotations

from pyspark.sql import Column, DataFrame, SparkSession
from pyspark.sql import functions as F


def sweep_ids(spark: SparkSession, max_id: int, repositories: DataFrame) -> DataFrame:
    """(id, book, status) for each ID from 1: whether a repository (book_id, book) answers. One row a book, so broadcast."""
    ids = spark.range(1, max_id + 1)
    hit = ids.join(F.broadcast(repositories.select(F.col("book_id").cast("long").alias("id"), "book")), "id", "left")
    return hit.select("id", "book", F.when(F.col("book").isNull(), "miss").otherwise("hit").alias("status"))


def classify_ids(sweep: DataFrame, listing: DataFrame) -> DataFrame:
    """Adds ``kind``: published (repository and listed), unpublished, listed_only, or absent."""
    listed = sweep.join(F.broadcast(listing.select(F.col("book_id").cast("long").alias("id"), F.lit(True).alias("listed"))), "id", "left")
    here = F.col("status") == "hit"
    kind = F.when(here & F.col("listed"), "published").when(here, "unpublished").when(F.col("listed"), "listed_only").otherwise("absent")
    return listed.select("id", "book", "status", kind.alias("kind"))


def usable_books(files: DataFrame) -> DataFrame:
    """Books with at least one TeX file that is not blank."""
    return files.where(F.length(F.trim("content")) > 0).groupBy("book").agg(F.count(F.lit(1)).alias("n_files"))


def word_count(c: Column) -> Column:
    return F.regexp_count(c, F.lit(r"[^\s]+")).cast("long")


def tex_inventory(files: DataFrame) -> DataFrame:
    """(book, n_files, n_words), and a row with a null book for the whole."""
    return files.rollup("book").agg(F.count(F.lit(1)).alias("n_files"), F.sum(word_count(F.col("content"))).alias("n_words"))


def classify_path(path: Column) -> Column:
    """What a file is by the usual layout of directories and names."""
    return F.when(path.rlike(r"(?i)(^|/)chapters?/[^/]+\.tex$"), "chapter").when(path.rlike(r"(?i)(^|/)main\.tex$"), "main").when(path.rlike(r"(?i)(^|/)local[^/]*\.tex$"), "local").otherwise("other")
