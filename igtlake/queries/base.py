"""What the queries share: the ledger, examples; and the same in SQL, which never sees TeX."""

from __future__ import annotations

from collections.abc import Callable

from pyspark.sql import DataFrame, SparkSession
from pyspark.sql import functions as F
from pyspark.sql.types import StructType

from ..functions import mint, tex
from ..operators import concepts, export, extract, langlink, search
from ..sources import corpus
from ..sources.workspace import Workspace


_STORED: dict[tuple, tuple[str, StructType]] = {}


def _state(spark: SparkSession, d: str) -> tuple:
    """Names, sizes and times of the given tables, so that what was stored from others is not read."""
    path = spark._jvm.org.apache.hadoop.fs.Path(d)
    found = path.getFileSystem(spark._jsc.hadoopConfiguration()).listStatus(path)
    return tuple(sorted((f.getPath().getName(), f.getLen(), f.getModificationTime()) for f in found))


def stored(spark: SparkSession, d: str, name: str, make: Callable[[], DataFrame]) -> DataFrame:
    """A table that follows from the given ones, written on first use, and read by every later query of the application.

    This is the lake: sources are extracted and linked once, and queried often.
    """
    key = (spark.sparkContext.applicationId, d, name, _state(spark, d))
    if key in _STORED:
        path = spark._jvm.org.apache.hadoop.fs.Path(_STORED[key][0] + "/_SUCCESS")
        if not path.getFileSystem(spark._jsc.hadoopConfiguration()).exists(path):
            del _STORED[key]
    if key not in _STORED:
        ws = Workspace(spark, "lake")
        _STORED[key] = (f"{ws.root}/{name}", ws.keep(make(), name, "zstd").schema)
    path, schema = _STORED[key]
    return spark.read.schema(schema).parquet(path)


def files(spark: SparkSession, d: str) -> DataFrame:
    """The typeset files. They follow from the given tables row by row, so they are made anew where they are read."""
    return corpus.typeset(spark, d)


#: What a later query may ask of a retained passage; words are cut from the lines when they are read.
_READ = ("source_line", "gloss_line", "translation", "lang_name_raw", "citation", "residue")


def _passages(spark: SparkSession, d: str) -> DataFrame:
    """The one stored copy of what extraction finds: every passage's verdict, and the lines of the retained ones.

    Words are not stored beside the lines, but for lines that don't give the same words again.
    """
    kept = F.col("verdict") == "retained"
    odd = lambda c: F.when(kept & (tex.tokenize(F.col(f"{c}_line")) != F.col(f"{c}_tokens")), F.col(f"{c}_tokens")).alias(f"{c}_tokens")

    def make() -> DataFrame:
        found = extract.judge(files(spark, d)).drop("raw")
        sizes = [F.when(kept, F.size("source_tokens")).alias("n_words"), F.when(kept, F.length("source_line")).alias("n_chars"), F.when(kept, mint.mint_id(F.col("source_line"))).alias("utt_id")]
        return found.select("book", "doc_id", "path", "ordinal", "verdict", *[F.when(kept, F.col(c)).alias(c) for c in _READ], *sizes, odd("source"), odd("gloss"))

    return stored(spark, d, "passages", make)


def ledger(spark: SparkSession, d: str, options: extract.ExtractOptions = extract.ExtractOptions()) -> DataFrame:
    """Every passage's verdict; that of the standard options is stored, with the lines of the retained passages only."""
    return extract.judge(files(spark, d), options) if options != extract.ExtractOptions() else _passages(spark, d)


def _kept(spark: SparkSession, d: str) -> DataFrame:
    return _passages(spark, d).where("verdict = 'retained'").drop("verdict", "residue")


def _worded(rows: DataFrame) -> DataFrame:
    """With ``words``, as ``extract.examples_of`` has them."""
    cut = lambda c: F.coalesce(f"{c}_tokens", tex.tokenize(F.col(f"{c}_line")))
    return rows.withColumn("words", tex.align_words(cut("source"), cut("gloss"))).drop("source_tokens", "gloss_tokens")


def examples(spark: SparkSession, d: str, options: extract.ExtractOptions = extract.ExtractOptions()) -> DataFrame:
    if options != extract.ExtractOptions():
        return extract.examples_of(ledger(spark, d, options), options)
    return _worded(_kept(spark, d))


def unique_examples(spark: SparkSession, d: str) -> DataFrame:
    """One row for each (book, utt_id); lines are shuffled once, words not at all."""
    return _worded(mint.dedup(_kept(spark, d)))


def mentions(spark: SparkSession, d: str) -> DataFrame:
    """Concepts that the recogniser finds, before any blacklist."""
    return stored(spark, d, "mentions", lambda: concepts.recognise(examples(spark, d), concepts.gazetteer(spark, d), keys=("book", "utt_id", "doc_id", "ordinal")))


def closure(spark: SparkSession, d: str) -> DataFrame:
    """(concept, ancestor, depth) above all mentioned concepts, before the ancestors' blacklist."""
    return stored(spark, d, "closure", lambda: concepts.superclass_closure(spark, concepts.edges(spark, d), mentions(spark, d).select("concept")))


def _attached(spark: SparkSession, d: str, rows: DataFrame) -> DataFrame:
    """Rows with their language, from the stored tables of names and books."""
    tables: list[DataFrame] = []

    def resolved() -> list[DataFrame]:
        tables[:] = tables or langlink.resolve_names(examples(spark, d), corpus.books(spark, d), langlink.catalogue(spark, d))
        return tables

    return langlink.attach_languages(rows, stored(spark, d, "names", lambda: resolved()[0]), stored(spark, d, "titles", lambda: resolved()[1]))


def linked(spark: SparkSession, d: str, options: langlink.LinkOptions = langlink.LinkOptions()) -> DataFrame:
    """Examples with their language; what the standard options find for names and books is stored."""
    if options != langlink.LinkOptions():
        return langlink.link_languages(examples(spark, d), corpus.books(spark, d), langlink.catalogue(spark, d), options)
    return _attached(spark, d, examples(spark, d))


def _enriched(spark: SparkSession, d: str, rows: DataFrame, unique: bool) -> DataFrame:
    return export.enrich(_attached(spark, d, rows), langlink.catalogue(spark, d), concepts.drop_mentions(mentions(spark, d)), concepts.prune_ancestors(closure(spark, d)), corpus.books(spark, d), unique=unique)


def enriched(spark: SparkSession, d: str) -> DataFrame:
    """Examples with language, category labels, concepts and ancestors as columns: what is exported and searched.

    Put together when it is read, from one stored copy of the lines and narrow tables beside it.
    """
    return _enriched(spark, d, examples(spark, d), unique=False)


_INDEXES: dict[tuple, search.Index] = {}


def stored_index(spark: SparkSession, d: str) -> search.Index:
    """The index of all examples by ``id`` (doc_id-ordinal), stored like the other tables of the lake."""
    key = (spark.sparkContext.applicationId, d, _state(spark, d))
    if key not in _INDEXES:
        _INDEXES[key] = search.write_index(search.build_index(_keyed(examples(spark, d)), "id", ["source_line", "translation"]), Workspace(spark, "lake"))
    return _INDEXES[key]


def _keyed(rows: DataFrame) -> DataFrame:
    return rows.withColumn("id", F.concat_ws("-", "doc_id", "ordinal"))


def keyed(spark: SparkSession, d: str) -> DataFrame:
    """Enriched examples with a key for search."""
    return _keyed(enriched(spark, d))


def apart(spark: SparkSession, d: str) -> tuple[DataFrame, DataFrame]:
    """Examples enriched but for their concepts, repeats among them, and (book, utt_id, doc_id, ordinal, concepts, ancestors): no line is moved."""
    rows = export.enrich_rows(_attached(spark, d, examples(spark, d)), langlink.catalogue(spark, d), corpus.books(spark, d))
    return rows, export.concept_lists(concepts.drop_mentions(mentions(spark, d)), concepts.prune_ancestors(closure(spark, d)), "book", "utt_id", "doc_id", "ordinal")


def unique_enriched(spark: SparkSession, d: str) -> DataFrame:
    """One enriched row for each (book, utt_id): repeats go first, then the rest meets its links by the same key."""
    return _enriched(spark, d, unique_examples(spark, d), unique=True)


#: Passages p(book, doc_id, line_no, line, k, w) and retained examples ex(…, ordinal, src, g, trn, about, thing, note);
#: ``about`` is what the typesetter meant, ``thing`` what a recogniser without inflection finds.
LINES = r"""
lines AS (
  SELECT source AS book, doc_id, unnest(string_split(text, chr(10))) AS line, generate_subscripts(string_split(text, chr(10)), 1) AS line_no FROM documents),
p AS (SELECT *, CAST((31 * doc_id + 7 * line_no) % 20 AS INTEGER) AS k, string_split(line, ' ') AS w FROM lines)"""

LEDGER = LINES + r""",
led AS (
  SELECT book, doc_id, line_no, k, w, row_number() OVER (PARTITION BY doc_id ORDER BY line_no) - 1 AS ordinal,
         CASE k WHEN 7 THEN 'commented' WHEN 2 THEN 'no_gloss_line' WHEN 0 THEN 'no_translation' WHEN 5 THEN 'no_translation'
                WHEN 1 THEN 'count_mismatch' WHEN 3 THEN 'count_mismatch' ELSE 'retained' END AS verdict
  FROM p WHERE k <> 4)"""

EXAMPLES = LEDGER + r""",
parts AS (SELECT p_partkey, p_name FROM part WHERE p_partkey < 200),
e0 AS (SELECT book, doc_id, line_no, ordinal, k, w, array_to_string(w, ' ') AS src FROM led WHERE verdict = 'retained'),
e1 AS (
  SELECT *, list_transform(range(1, len(w) + 1), lambda j: struct_pack(
      b := CASE WHEN regexp_replace(w[j], '[^\p{L}]', '', 'g') = '' THEN 'x' ELSE lower(regexp_replace(w[j], '[^\p{L}]', '', 'g')) END,
      m := CASE WHEN (j - 1 + length(w[j])) % 6 = 5 AND length(w[j]) % 7 = 0 THEN 6 ELSE (j - 1 + length(w[j])) % 6 END)) AS bm FROM e0),
ex AS (
  SELECT e1.*, substr(sha256(src), 1, 10) AS utt_id,
         list_transform(bm, lambda x: CASE x.m WHEN 0 THEN x.b || '=DEF' WHEN 1 THEN 'PL' WHEN 2 THEN x.b || '-3SG.NOM' WHEN 5 THEN x.b || '.PST' WHEN 6 THEN x.b || '.EVIT' ELSE x.b END) AS g,
         CASE (doc_id + line_no) % 9 WHEN 0 THEN 'They don''t see the ' || p_name || '.' WHEN 1 THEN 'Nothing more was said.' WHEN 2 THEN 'They saw the ' || p_name || 's today.' ELSE 'They saw the ' || p_name || ' today.' END AS trn,
         CASE (doc_id + line_no) % 9 WHEN 1 THEN NULL ELSE p_name END AS about,
         CASE (doc_id + line_no) % 9 WHEN 1 THEN NULL WHEN 2 THEN 'class:' || split_part(p_name, ' ', 1) ELSE p_name END AS thing,
         CASE (3 * doc_id + line_no) % 5 WHEN 0 THEN n_name WHEN 1 THEN substr(n_name, 2) WHEN 2 THEN n_name || '/' || ['AUTOMOBILE', 'BUILDING', 'FURNITURE', 'HOUSEHOLD', 'MACHINERY'][doc_id % 5 + 1] WHEN 4 THEN 'Unrecorded speech' END AS note,
         CASE WHEN k = 8 OR line_no % 4 = 0 THEN book END AS citation
  FROM e1 JOIN parts ON p_partkey = (7 * doc_id + line_no) % 200 JOIN nation ON n_nationkey = (doc_id + line_no) % 25)"""

UNIQUE = EXAMPLES + r""",
uq AS (
  SELECT * FROM (SELECT *, count(*) OVER (PARTITION BY book, utt_id) AS n_repeats, row_number() OVER (PARTITION BY book, utt_id ORDER BY doc_id, ordinal) AS first_of FROM ex) WHERE first_of = 1)"""
