"""The corpus pipeline: toxicity, language identification, near-duplicates, packing.

Each stage reads whole documents (doc_id, text, lang, source, n_chars and any further columns,
whose names may clash with those of an operator's results) and keeps or drops whole rows; the
last says where each document lies. Defined cases: rows without doc_id are judged by nothing
that needs one, and stay; null and empty texts aren't toxic, have no language, so the second
stage drops them, and are no copies of anything; a repeated row is judged with its doc_id, of
which one row stays after near-dedup; texts of any length are read whole; ties between copies
go to the smallest doc_id; an empty table gives an empty one.
"""

from __future__ import annotations

from pyspark.sql import DataFrame, SparkSession
from pyspark.sql import functions as F

from igtlake.llm import language_id as language
from igtlake.llm import near_dedup, packing, toxicity
from igtlake.llm.common import Workspace
from igtlake.llm.queries import language_model, read, remainder


def drop_toxic(spark: SparkSession, docs: DataFrame, sf_dir: str) -> DataFrame:
    """Documents that the models call toxic go; a repeated doc_id goes if any of its rows does."""
    labels = read(spark, sf_dir, "labels").select("doc_id", "toxic")
    found = toxicity.toxicity(spark, docs, labels, train=remainder(5) != 0, fold=remainder(5) == 1)
    bad = Workspace(spark, "toxic").keep(found.where("predicted = 1").select("doc_id").distinct(), "ids")
    return docs.join(bad, "doc_id", "left_anti").select(docs.columns)


def known_language(spark: SparkSession, docs: DataFrame, sf_dir: str) -> DataFrame:
    """Documents without any language (no text, or no letters) go."""
    found = language.language_id(spark, docs, language_model(spark, sf_dir))
    bad = Workspace(spark, "no-language").keep(found.where("lang_pred = 'und'").select("doc_id").distinct(), "ids")
    return docs.join(bad, "doc_id", "left_anti").select(docs.columns)


def one_of_each(spark: SparkSession, docs: DataFrame, sf_dir: str) -> DataFrame:
    """The document with the smallest doc_id of each group of near-duplicates stays, and one row of each doc_id.

    Only doc_ids that occur again are gathered, by an aggregate that is summed before the shuffle.
    """
    ws = Workspace(spark, "copies")
    found = ws.keep(near_dedup.near_duplicates(spark, docs).select("doc_id", "kept"), "found")
    gone = ws.keep(found.where(~F.col("kept")).select("doc_id").distinct(), "ids")
    again = ws.keep(found.where("kept and doc_id is not null").groupBy("doc_id").count().where("count > 1").select("doc_id"), "again")
    left = docs.join(gone, "doc_id", "left_anti").select(docs.columns)
    if again.isEmpty():
        return left
    order = [f.name for f in docs.schema if "map<" not in f.dataType.simpleString() and "variant" not in f.dataType.simpleString()]
    first = left.join(again, "doc_id", "left_semi").groupBy("doc_id").agg(F.min_by(F.struct(*docs.columns), F.struct(*order)).alias("row")).select("row.*")
    return left.join(again, "doc_id", "left_anti").select(docs.columns).unionByName(first)


def packed(spark: SparkSession, docs: DataFrame, sf_dir: str) -> DataFrame:
    """Where each document lies in the training bins."""
    return packing.pack(spark, docs)


STAGES = [("toxicity", drop_toxic), ("language_id", known_language), ("near_dedup", one_of_each), ("best_fit_packing", packed)]

#: SQL can express neither the models nor the packing; tests compare with brute force.
ORACLE_SQL = None


def run(spark: SparkSession, sf_dir: str) -> DataFrame:
    """All stages over documents; each result is written as Parquet and read again."""
    ws = Workspace(spark, "pipeline")
    docs = read(spark, sf_dir, "documents")
    for i, (name, stage) in enumerate(STAGES):
        docs = ws.keep(stage(spark, docs, sf_dir), f"{i}-{name}")
    return docs
