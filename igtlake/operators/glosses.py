"""Category labels of gloss lines and the standard list."""

from __future__ import annotations

from pyspark.sql import Column, DataFrame, SparkSession
from pyspark.sql import functions as F

from ..constants import ABBREVIATIONS


def extract_abbreviations(gloss: Column) -> Column:
    """All labels of a gloss line in order: capitals between separators; a person digit before a label counts apart."""
    parts = F.filter(F.split(gloss, r"[-=.:<>\[\]/\s()]+"), lambda x: x.rlike(r"^([123]?[A-Z][A-Z0-9]*|[123])$"))
    return F.flatten(F.transform(parts, lambda x: F.when(x.rlike("^[123][A-Z]"), F.array(F.substring(x, 1, 1), F.substring(x, 2, 100))).otherwise(F.array(x))))


def standard_list(spark: SparkSession) -> DataFrame:
    return spark.createDataFrame(list(ABBREVIATIONS.items()), "label string, meaning string")


def link_abbreviations(utterances: DataFrame) -> DataFrame:
    """(book, doc_id, ordinal, label, meaning, known): one row a label token; unknown labels have no meaning."""
    labels = utterances.select("book", "doc_id", "ordinal", F.explode(extract_abbreviations(F.col("gloss_line"))).alias("label"))
    return labels.join(F.broadcast(standard_list(utterances.sparkSession)), "label", "left").withColumn("known", F.col("meaning").isNotNull())


def abbreviation_stats(utterances: DataFrame) -> DataFrame:
    """(label, known, n_examples, n_tokens); counted within each example first, so no distinct is shuffled."""
    own = utterances.select(F.explode(F.array_distinct(F.col("labels"))).alias("label"), "labels") if "labels" in utterances.columns else utterances.select(extract_abbreviations(F.col("gloss_line")).alias("labels")).select(F.explode(F.array_distinct("labels")).alias("label"), "labels")
    counted = own.select("label", F.size(F.filter("labels", lambda x: x == F.col("label"))).alias("k")).groupBy("label").agg(F.count(F.lit(1)).alias("n_examples"), F.sum("k").alias("n_tokens"))
    return counted.join(F.broadcast(standard_list(utterances.sparkSession)), "label", "left").select("label", F.col("meaning").isNotNull().alias("known"), "n_examples", "n_tokens")


def abbreviation_matrix(utterances: DataFrame, labels: list[str], by: str = "book") -> DataFrame:
    """Label tokens by language or book, one column a label."""
    own = utterances.select(by, F.explode(extract_abbreviations(F.col("gloss_line"))).alias("label"))
    return own.groupBy(by).pivot("label", labels).agg(F.count(F.lit(1))).fillna(0, labels)
