"""A selection of queries against their SQL in DuckDB; the driver compares all of them."""

import duckdb
import pytest

from igtlake.queries import extras, paper, surface
from igtlake.sources.io import TABLES

CHOSEN = ["harvest_sweep", "extraction_ablation", "examples_extracted", "morpheme_pairs", "natural_retrieval_summary", "review_confusion", "lang_ablation", "lang_family_rollup", "lgr_counts", "concept_ablation", "concept_closure", "linked_json_rows", "quads_counts", "quads_links", "linked_json_quads", "plain_json_rows", "cldf_examples", "cldf_views", "fair_report", "funnel", "review_sample", "resolve_formats", "concept_suspects", "concept_accuracy", "lgr_unknown", "search_bool", "search_facets", "search_page", "tiers_xml", "op_join_asof_note", "op_join_interval", "stream_sessions", "snapshot_drift", "stream_running_ratio"]
QUERIES = paper.QUERIES | surface.QUERIES | extras.QUERIES
ORACLES = paper.ORACLES | surface.ORACLES | extras.ORACLES


@pytest.fixture(scope="module")
def db(sf):
    con = duckdb.connect()
    for t in TABLES:
        con.sql(f"CREATE VIEW {t} AS SELECT * FROM read_parquet('{sf}/{t}.parquet')")
    return con


def plain(v):
    return round(v, 6) if isinstance(v, float) else str(v) if hasattr(v, "isoformat") else v


@pytest.mark.parametrize("name", CHOSEN)
def test_query_equals_sql(spark, sf, db, name):
    got = QUERIES[name](spark, sf)
    want = db.sql(ORACLES[name])
    columns = sorted(got.columns)
    assert columns == sorted(want.columns)
    at = [want.columns.index(c) for c in columns]
    key = lambda r: tuple(str(x) for x in r)
    a = sorted((tuple(plain(r[c]) for c in columns) for r in got.collect()), key=key)
    b = sorted((tuple(plain(r[i]) for i in at) for r in want.fetchall()), key=key)
    assert a == b


def test_every_oracle_has_a_query():
    assert set(ORACLES) <= set(QUERIES) and len(QUERIES) > 100


def test_lines_are_whole(spark, sf, db):
    """Examples hold every word of their lines, the longest too."""
    longest = db.sql("SELECT max(len(string_split(l, ' '))) FROM (SELECT doc_id, unnest(string_split(text, chr(10))) AS l FROM documents)").fetchall()[0][0]
    got = max(len(r["source_line"].split(" ")) for r in QUERIES["examples_extracted"](spark, sf).select("source_line").collect())
    assert longest >= got > 100


def test_stored_tables_follow_their_sources(spark, sf, tmp_path):
    """What is stored from a folder is made again when the folder's tables change."""
    for t in TABLES:
        df = spark.read.parquet(f"{sf}/{t}.parquet")
        (df.where("doc_id < 20") if t == "documents" else df).coalesce(1).write.parquet(f"file://{tmp_path}/{t}.parquet")
    d = f"file://{tmp_path}"
    first = {r["verdict"]: r["n"] for r in QUERIES["verdicts_by_reason"](spark, d).collect()}
    assert first == {r["verdict"]: r["n"] for r in QUERIES["verdicts_by_reason"](spark, d).collect()}
    spark.read.parquet(f"{sf}/documents.parquet").where("doc_id < 10").coalesce(1).write.mode("overwrite").parquet(f"{d}/documents.parquet")
    assert sum(r["n"] for r in QUERIES["verdicts_by_reason"](spark, d).collect()) < sum(first.values())


def test_lines_are_stored_once(spark, sf):
    """Of all stored tables only one holds texts."""
    from igtlake.queries import base

    assert base.unique_enriched(spark, sf).count()
    held = [k[2] for k, (_, schema) in base._STORED.items() if k[1] == sf and {"content", "source_line", "words"} & set(schema.names)]
    assert held == ["passages"]


def test_first_of_repeats_keeps_its_own_concepts(spark):
    """A repeat's mentions don't pass to the first example, which has none."""
    from igtlake.operators import export

    text = "book string, utt_id string, doc_id long, ordinal int, "
    rows = spark.createDataFrame([("b", "u", 1, 0, "x=DEF", ("l1", "language", "exact")), ("b", "v", 1, 1, "x", ("l1", "language", "exact"))], text + "gloss_line string, lang struct<code: string, level: string, method: string>")
    found = spark.createDataFrame([("b", "u", 2, 5, "anvil"), ("b", "v", 1, 1, "anvil"), ("b", "v", 2, 0, "rod")], text + "concept string")
    up = spark.createDataFrame([("anvil", "tool", 1)], "concept string, ancestor string, depth int")
    cat = spark.createDataFrame([("l1", "L", "language", None)], "code string, name string, level string, parent_code string")
    books = spark.createDataFrame([("b", "CC0-1.0")], "book string, license string")
    got = {r["utt_id"]: (r["concepts"], r["ancestors"], r["labels"], r["license"]) for r in export.enrich(rows, cat, found, up, books, unique=True).collect()}
    assert got == {"u": ([], [], ["DEF"], "CC0-1.0"), "v": (["anvil"], ["tool"], [], "CC0-1.0")}


@pytest.mark.parametrize("name", ["representations_agree", "linked_json_quads"])
def test_forms_are_compared_in_place(spark, sf, name):
    """What was exported and what was read back stand in one row; no text meets another row's."""
    plan = QUERIES[name](spark, sf)._jdf.queryExecution().optimizedPlan().toString()
    assert "FullOuter" not in plan and not [x for x in plan.splitlines() if "Join LeftOuter" in x and "translation" in x]
    assert name != "representations_agree" or "Join" not in plan
