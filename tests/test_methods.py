import os

import pytest
from pyspark.sql import functions as F

from igtlake.constants import RESOURCE_CLASSES
from igtlake.functions.mint import dedup
from igtlake.operators import baselines, concepts, evaluate, export, langlink, search
from igtlake.plans.facade import IGTLake
from igtlake.queries.base import examples
from igtlake.sources import corpus, io
from igtlake.streaming import stream


@pytest.fixture(scope="module")
def utterances(spark, sf):
    return dedup(examples(spark, sf)).cache()


def test_resource_class_arithmetic():
    n = dict(RESOURCE_CLASSES)
    assert n[5] + n[4] + n[3] + n[2] == 72 and n[1] + n[0] == 2413 and round(100 * n[5] / sum(n.values()), 2) == 0.28


def test_precision_recall():
    p, r, f = evaluate.prf(72, 0, 12)
    assert p == 1 and round(r, 4) == 0.8571 and round(f, 4) == 0.9231  # printed as 91.9 per cent in the reference
    assert evaluate.prf(0, 0, 0) == (None, None, None)


def test_confusion_on_the_sample(spark):
    rows = [(True, True)] * 72 + [(False, True)] * 12 + [(False, False)] * 16
    got = evaluate.confusion(spark.createDataFrame(rows, "r boolean, g boolean"), F.col("r"), F.col("g")).first()
    assert (got["tp"], got["fp"], got["fn"], got["tn"], got["recall"], got["f1"]) == (72, 0, 12, 16, 0.857143, 0.923077)


def test_two_stage_sample_draws_small_books(spark):
    rows = spark.createDataFrame([("big", i, 0) for i in range(500)] + [("small", i, 0) for i in range(30)], "book string, doc_id long, ordinal int")
    two = {r["book"]: r["count"] for r in evaluate.two_stage_sample(rows, 40, "s").groupBy("book").count().collect()}
    flat = {r["book"]: r["count"] for r in evaluate.flat_sample(rows, 40, "s").groupBy("book").count().collect()}
    assert sum(two.values()) == 40 and two["small"] > flat.get("small", 0)
    assert evaluate.two_stage_sample(rows, 10_000, "s").count() == 530


LANGUOIDS = [("lang0001", "Kamang", "language", None), ("lang0002", "Northern Kamu", "language", None), ("dial0001", "Kamu West", "dialect", None), ("lang0003", "Twin", "language", None), ("lang0004", "Twin", "language", None)]


def test_partial_names(spark):
    cat = spark.createDataFrame(LANGUOIDS, "code string, name string, level string, parent_code string")
    names = spark.createDataFrame([("amang",), ("Kamu",), ("Kam",), ("absent",), ("",)], "name string")
    got = {r["name"]: (r["code"], r["method"]) for r in langlink.link_partial(names, cat).collect()}
    assert got == {"amang": ("lang0001", "partial_single"), "Kamu": ("lang0002", "partial_one_language")}
    single = {r["name"] for r in langlink.link_partial(names, cat, one_language=False).collect()}
    assert single == {"amang"}
    twins = langlink.link_exact(spark.createDataFrame([("Twin",), ("KAMANG",)], "name string"), cat).collect()
    assert [(r["name"], r["code"]) for r in twins] == [("KAMANG", "lang0001")]


def test_title_rule_and_precedence(spark):
    cat = spark.createDataFrame(LANGUOIDS, "code string, name string, level string, parent_code string")
    books = spark.createDataFrame([("b", "A grammar of Northern Kamu"), ("c", "Topics")], "book string, title string")
    rows = spark.createDataFrame([("b", "Kamang"), ("b", None), ("c", None), ("c", "amang")], "book string, lang_name_raw string")
    code = lambda o: sorted((r["book"], r["lang_name_raw"] or "", r["lang"]["code"], r["lang"]["method"]) for r in langlink.link_languages(rows, books, cat, o).collect())
    assert code(langlink.LinkOptions()) == [("b", "", "lang0002", "title"), ("b", "Kamang", "lang0001", "exact"), ("c", "", None, "none"), ("c", "amang", "lang0001", "partial_single")]
    assert code(langlink.LinkOptions(title_overrides=True))[1] == ("b", "Kamang", "lang0002", "title")


def test_closure_ends_on_cycles(spark):
    graph = spark.createDataFrame([("x", "a", "instance"), ("a", "b", "subclass"), ("b", "a", "subclass"), ("b", "c", "subclass"), ("c", "d", "instance")], "child string, parent string, kind string")
    seeds = spark.createDataFrame([("x",)], "concept string")
    got = {(r["ancestor"], r["depth"]) for r in concepts.superclass_closure(spark, graph, seeds).collect()}
    assert got == {("a", 1), ("b", 2), ("c", 3)}
    assert {r["ancestor"] for r in concepts.superclass_closure(spark, graph, seeds, cut=["b"]).collect()} == {"a"}


def test_recognition_is_leftmost_longest(spark):
    u = spark.createDataFrame([("b", 1, 0, "They don't see the blue bolt and the bolt."), ("b", 2, 0, None), ("b", 3, 0, "")], "book string, doc_id long, ordinal int, translation string")
    names = spark.createDataFrame([("blue bolt", "bb"), ("bolt", "b"), ("blue", "c"), ("don't", "song")], "surface string, concept string")
    got = sorted((r["start"], r["concept"]) for r in concepts.recognise(u, names).collect())
    assert got == [(1, "song"), (4, "bb"), (8, "b")]
    assert [r["concept"] for r in concepts.drop_mentions(concepts.recognise(u, names)).orderBy("start").collect()] == ["bb", "b"]


def test_suspects_are_found_by_structure(spark):
    """In a graph that holds none of the fixed names."""
    rows = [("goat", "mammal"), ("cow", "mammal"), ("mammal", "animal"), ("fish", "animal"), ("animal", "organism"), ("organism", "thing"), ("sweat", "fluid"), ("blood", "fluid"), ("fluid", "organism"), ("sweat", "horrid"),
            ("p", "q"), ("q", "p"), ("hot stone", "stone"), ("hot soup", "soup"), ("cold stone", "stone"), ("cold soup", "soup"), ("grey area", "area"), ("stone", "thing"), ("soup", "thing"), ("cow", "type:C1"), ("cow", "brand:X")]
    graph = spark.createDataFrame([(a, b, "subclass") for a, b in rows], "child string, parent string, kind string")
    got = sorted((r["kind"], r["concept"], r["evidence"]) for r in concepts.suspect_ancestors(graph).collect())
    assert [x for x in got if x[0] == "misuse"] == [("misuse", "p", "q"), ("misuse", "q", "p"), ("misuse", "sweat", "horrid")]
    assert [x[1] for x in got if x[0] == "conjunct"] == ["cold soup", "cold stone", "hot soup", "hot stone"]
    assert [x[1] for x in got if x[0] == "upper_chain"] == ["grey area"]
    assert [x[1] for x in got if x[0] in ("economic", "regional")] == ["type:C1", "brand:X"]


def test_each_fair_assertion_can_fail(spark, sf):
    """One planted fault for each principle that is checked on rows."""
    from igtlake.queries.base import unique_enriched

    rows = unique_enriched(spark, sf).limit(40).cache()
    books = corpus.books(spark, sf)
    failed = lambda u, b=books: {r["principle"]: r["failed"] for r in evaluate.fair_report(u, b).collect()}
    fine = failed(rows)
    one = rows.orderBy("book", "utt_id").limit(1)
    rest = rows.join(one.select("book", "utt_id"), ["book", "utt_id"], "left_anti")
    broken = lambda **k: rest.unionByName(one.withColumns(k))
    none = F.lit(None).cast("string")
    faults = {
        "F1": rows.unionByName(one), "F2": broken(path=none), "F4": broken(source_line=F.lit("1 2"), translation=F.lit("?")), "A1.1": broken(book=F.lit("a b")),
        "I1": broken(utt_id=F.lit("a b")), "I3": broken(lang_code=none, labels=F.array().cast("array<string>"), concepts=F.array().cast("array<string>")),
        "R1.1": broken(license=F.lit("all rights reserved")), "R1.2": broken(citation=none), "R1.3": broken(gloss_line=F.lit("x.NOSUCH")),
    }
    for name, frame in faults.items():
        assert failed(frame)[name] >= max(1, fine[name]) and (failed(frame)[name] > fine[name] or one.where("citation is null").count() or fine[name]), name
    assert fine["F1"] == fine["F4"] == fine["I1"] == fine["I2"] == fine["F3"] == 0


def test_fair_report_moves_no_line(spark, sf):
    """The registered query shuffles counts and concepts only, and tells the same as from whole rows."""
    from igtlake.queries.base import apart, unique_enriched
    from igtlake.queries.paper import QUERIES

    def nodes(p):
        p = p.initialPlan() if p.nodeName() == "AdaptiveSparkPlan" else p
        yield p
        for i in range(p.children().size()):
            yield from nodes(p.children().apply(i))

    report, books = QUERIES["fair_report"](spark, sf), corpus.books(spark, sf)
    moved = [p.output().mkString(" ") for p in nodes(report._jdf.queryExecution().executedPlan()) if p.nodeName() == "Exchange"]
    assert moved and not [m for m in moved if "line" in m or "translation" in m or "words" in m]
    figures = lambda df: {r["principle"]: (r["checked"], r["failed"]) for r in df.collect()}
    assert figures(report) == figures(evaluate.fair_report(unique_enriched(spark, sf), books))
    rows, links = apart(spark, sf)
    assert rows.count() > figures(report)["F1"][0]
    odd = links.withColumn("ancestors", F.array(F.lit("a<b")))  # faults of concepts count too, repeats' aside
    assert figures(evaluate.fair_report(rows, books, odd, first=True))["I1"][1] == unique_enriched(spark, sf).where("size(concepts) > 0").count() > 0
    bare = evaluate.fair_report(rows.withColumns({"lang_code": F.lit(None).cast("string"), "labels": F.array().cast("array<string>")}), books, links, first=True)
    assert figures(bare)["I3"][1] == unique_enriched(spark, sf).where("size(concepts) = 0").count()


def test_even_splits_are_not_dealt(spark, tmp_path):
    """Rows are moved only if some split holds more than two cores' share."""
    from igtlake.sources.io import spread

    cores = spark.sparkContext.defaultParallelism
    dealt = lambda df: "Exchange" in spread(df, "id")._jdf.queryExecution().executedPlan().toString()
    spark.range(1000).repartition(cores).write.parquet(f"file://{tmp_path}/even")
    spark.range(1000).coalesce(1).write.parquet(f"file://{tmp_path}/one")
    even, one = (spark.read.parquet(f"file://{tmp_path}/{n}") for n in ("even", "one"))
    assert even.rdd.getNumPartitions() < 2 * cores and not dealt(even) and dealt(one)
    assert not dealt(one.where("id < 0")) and spread(one, "id").count() == spread(even, "id").count() == 1000


def test_long_literals_are_in_the_grammar(spark):
    """One word of 100,000 signs, with escapes; a grammar that goes back in it would exhaust the stack."""
    line = F.concat(F.lit('<a> <b> "'), F.repeat(F.lit('x\\"'), 50_000), F.lit('"@en <g> .'))
    got = spark.range(1).select(line.rlike(evaluate.NQUAD).alias("fits"), F.replace(line, F.lit('"@'), F.lit('@')).rlike(evaluate.NQUAD).alias("open")).first()
    assert got["fits"] and not got["open"]


def test_links_survive_every_representation(spark, sf):
    from igtlake.queries.base import unique_enriched

    rows = unique_enriched(spark, sf)
    back = export.linked_json_to_utterances(export.to_linked_json(rows))
    cols = ["book", "utt_id", "lang_code", "labels", "concepts", "ancestors"]
    assert rows.select(cols).exceptAll(back.select(cols)).isEmpty() and rows.where("lang_code is not null and size(concepts) > 0 and size(ancestors) > 0").count() > 100
    quads = export.to_quads(rows)
    assert quads.exceptAll(export.linked_json_to_quads(export.to_linked_json(rows))).isEmpty()
    tags = {r["o_lang"] for r in quads.where("p like '%label'").select("o_lang").distinct().collect()}
    assert "und-x-lang0020" in tags and "und" in tags and all(len(t.split("-")[-1]) <= 8 for t in tags)


def test_quads_text_and_order(spark, utterances):
    lines = export.quads_to_text(export.to_quads(utterances))
    assert lines.where(~F.col("line").rlike(r'^<[^>]+> <[^>]+> (<[^>]+>|"(?:[^"\\]|\\.)*"(@[a-zA-Z-]+|\^\^<[^>]+>)?) <[^>]+> \.$')).isEmpty()


def test_resolvers(spark, utterances):
    row = utterances.first()
    kinds = {e: export.resolve_utterance(utterances, row["book"], row["utt_id"], e).first()["format"] for e in ("htm", "json", "jsonld", "nq", "pdf")}
    assert kinds == {"htm": "html", "json": "json", "jsonld": "ldjson", "nq": "quads", "pdf": "error"}
    assert export.resolve_book(utterances, row["book"]).first()["format"] == "redirect"
    assert export.resolve_book(utterances, row["book"], "ld").count() == utterances.where(F.col("book") == row["book"]).count()


def test_index_agrees_with_scan(spark, utterances):
    index = search.build_index(utterances, "utt_id", ["source_line", "translation"])
    for term in ("anvil", "today", "nosuchword"):
        a = {r["key"] for r in search.field_match(index, "translation", [term]).collect()}
        b = {r["key"] for r in search.scan_search(utterances, "utt_id", "translation", [term]).collect()}
        assert a == b


def test_query_language_and_highlight(spark):
    r = search.parse_query('{"query": {"bool": {"must": [{"match": {"translation": "Blue bolt"}}], "filter": [{"term": {"book": "b"}}, {"range": {"n_words": {"gte": 2}}}]}}, "sort": ["n_words"], "from": 15, "size": 10}')
    assert (r.query, r.fields, r.terms, r.ranges["n_words"][0], r.sort, r.start) == (["blue", "bolt"], ["translation"], {"book": "b"}, 2, "n_words", 15)
    for bad in ('{"query": {"fuzzy": {"a": "b"}}}', '{"query": {"bool": {"mustn": []}}}', '{"aggs": {}}', '{"query": {"range": {"a": {"gt": 1}}}}', '{"query": {"bool": {"must": [{"match": {"a": "b"}}, {"match": {"c": "d"}}]}}}', '{"from": -1}'):
        with pytest.raises(ValueError):
            search.parse_query(bad)
    df = spark.createDataFrame([("The Bolt, bolts: 3sg a+b (x$1).",)], "t string")
    mark = lambda terms: df.select(search.highlight(F.col("t"), terms)).first()[0]
    assert mark(["bolt"]) == "The <em>Bolt</em>, bolts: 3sg a+b (x$1)."
    assert mark(["3sg"]) == "The Bolt, bolts: <em>3sg</em> a+b (x$1)."
    assert mark(["a+b"]) == "The Bolt, bolts: 3sg <em>a+b</em> (x$1)."
    assert mark([]) == mark([""]) == "The Bolt, bolts: 3sg a+b (x$1)."


def test_must_not_should_and_odd_offsets(spark):
    rows = spark.createDataFrame([(f"k{i:02}", ["red bolt", "blue bolt", "red ring"][i % 3], f"b{i % 2}", ["t"] if i % 4 else ["u"]) for i in range(30)], "id string, text string, book string, tags array<string>")
    index = search.build_index(rows, "id", ["text"])
    ids = lambda q: sorted(r["id"] for r in search.search(index, rows, "id", search.parse_query(q)).collect())
    every = {r["id"]: r for r in rows.collect()}
    assert ids('{"query": {"bool": {"must": {"match": {"text": "bolt"}}, "must_not": [{"match": {"text": "blue"}}, {"term": {"book": "b1"}}]}}}') == [i for i, r in every.items() if r["text"] == "red bolt" and r["book"] == "b0"]
    assert ids('{"query": {"bool": {"should": [{"match": {"text": "ring"}}, {"term": {"tags": "u"}}]}}}') == [i for i, r in every.items() if "ring" in r["text"] or "u" in r["tags"]]
    assert len(ids('{"query": {"bool": {"must": [{"match": {"text": "bolt"}}], "should": [{"term": {"book": "b0"}}]}}}')) == 20
    request = search.parse_query('{"query": {"match": {"text": "bolt"}}, "from": 15, "size": 10}')
    found = search.run_search(index, rows, "id", request)
    order = sorted((r["id"] for r in every.values() if "bolt" in r["text"]))
    assert found.total == 20 and [r["id"] for r in found.rows] == order[15:20]


def test_stored_index_reads_the_folders_of_its_terms(spark, utterances):
    from igtlake.sources.workspace import Workspace

    plain = search.build_index(utterances.withColumn("id", F.concat_ws("/", "book", "utt_id")), "id", ["translation"])
    kept = search.write_index(plain, Workspace(spark, "test-index"), parts=8)
    for terms in (["anvil"], ["anvil", "blue", "nosuchword"], []):
        a, b = (sorted((r["key"], round(r["score"], 9)) for r in search.multi_match(i, terms).collect()) for i in (plain, kept))
        assert a == b
    plan = search.multi_match(kept, ["anvil"])._jdf.queryExecution().executedPlan().toString()
    assert "PartitionFilters: [isnotnull(part" in plan or "PartitionFilters: [(part" in plan or "part#" in plan.split("PartitionFilters")[1][:200]


def test_markers_and_xml(spark):
    df = spark.createDataFrame([("a b", "c d", "x < y & z")], "s string, g string, t string")
    m = df.select(F.explode(F.array(baselines.from_markers(baselines.to_markers(F.col("s"), F.col("s"), F.col("g"), F.col("t"))))).alias("m")).first()["m"]
    assert m == {"tx": "a b", "mb": "a b", "ge": "c d", "ft": "x < y & z"}
    for profile in baselines.PROFILES:
        back = baselines.from_tiers_xml(df.select(baselines.to_tiers_xml(F.col("s"), F.col("g"), F.col("t"), profile).alias("x")), "x", profile).first()
        assert (back["source_line"], back["gloss_line"], back["translation"], back["ok"]) == ("a b", "c d", "x < y & z", True)
    bad = baselines.from_tiers_xml(spark.createDataFrame([("<phrase><word><form>a</form></word></phrase>",), ("junk",), (None,)], "x string"), "x", "plain")
    assert {r["ok"] for r in bad.collect()} == {False}


def test_tier_tree(spark):
    rows = [("u", None, "phrase", 0, None), ("w1", "u", "word", 0, "a-b"), ("w2", "u", "word", 1, "c"), ("m1", "w1", "morph", 0, "a"), ("m2", "w1", "morph", 1, "b")]
    got = {r["tier"]: r["labels"] for r in baselines.tiers_to_utterances(spark.createDataFrame(rows, "node string, parent string, tier string, pos int, label string")).collect()}
    assert got == {"word": ["a-b", "c"], "morph": ["a", "b"]}


def test_sources_and_sinks(spark, utterances, tmp_path):
    d = f"file://{tmp_path}"
    small = utterances.limit(30).cache()
    io.write_snapshot(small, f"{d}/snap", version="v1", buckets=4)
    back = spark.read.parquet(f"{d}/snap")
    assert back.count() == 30 and "version" in back.columns
    tables = export.to_cldf(small, spark.createDataFrame([("src0", "t", "l")], "book string, title string, license string"))
    io.write_csv(tables["examples"], f"{d}/csv")
    again = export.from_cldf(io.read_csv(spark, f"{d}/csv", tables["examples"].schema))
    assert {(r["utt_id"], r["source_line"], len(r["words"])) for r in again.collect()} == {(r["utt_id"], r["source_line"], len(r["words"])) for r in small.collect()}
    os.makedirs(tmp_path / "tex/bookA")
    (tmp_path / "tex/bookA/one.tex").write_text("\\gll a \\\\\n b \\\\\n\\glt `c'\n")
    assert [(r["book"], r["content"][:4]) for r in io.read_tex(spark, f"{d}/tex").collect()] == [("bookA", "\\gll")]
    io.write_json(small.select("book", "utt_id"), f"{d}/json")
    assert io.read_json(spark, f"{d}/json", small.select("book", "utt_id").schema).where("book IS NOT NULL").count() == 30
    ddl, rows = io.sql_dump(small.select("book", "n_words"), "t")
    assert ddl == "CREATE TABLE t (book TEXT, n_words INTEGER);" and rows.first()[0].startswith("INSERT INTO t VALUES ('src")


def test_stream_equals_batch(spark, sf, tmp_path):
    files = corpus.typeset(spark, sf)
    for i in range(3):
        files.where(F.col("doc_id") % 3 == i).coalesce(1).write.parquet(f"file://{tmp_path}/in/{i}")
    src = stream.read_stream(spark, f"file://{tmp_path}/in/*", stream.FILES)
    got = stream.run_available(stream.stream_extract(src).select("book", "utt_id", "doc_id"), "t_extract", f"file://{tmp_path}/c1")
    want = examples(spark, sf).select("book", "utt_id", "doc_id")
    assert got.exceptAll(want).isEmpty() and want.exceptAll(got).isEmpty()


def test_late_rows_are_dropped(spark, sf, tmp_path):
    e = io.load(spark, sf, "events")
    for i, part in enumerate(("ts >= '2024-01-20'", "ts >= '2024-01-19' AND ts < '2024-01-20'", "ts < '2024-01-10'")):
        path = tmp_path / f"in/{i}"
        e.where(part).coalesce(1).write.parquet(f"file://{path}")
        for f in path.glob("*.parquet"):
            os.utime(f, (1_700_000_000 + 100 * i,) * 2)  # files are taken in order of their time
    src = stream.with_lateness(stream.read_stream(spark, f"file://{tmp_path}/in/*", stream.EVENTS))
    out = stream.run_available(stream.stream_windows(src), "t_late", f"file://{tmp_path}/c2")
    assert out.count() > 0 and out.where("start < '2024-01-10'").isEmpty()


def test_facade(spark, sf):
    lake = IGTLake(spark, sf)
    assert lake.evaluate().first()["commands"] == 1741
    found = lake.search(search.SearchRequest(query=["anvil"], size=5))
    texts = lake.enriched().where(F.array_contains(search.analyse(F.col("translation")), "anvil") | F.array_contains(search.analyse(F.col("source_line")), "anvil")).count()
    assert found.total == texts > 5 and len(found.rows) == 5 and found.elapsed_ms > 0  # IDs that repeat between books stay apart
    assert lake.search(search.SearchRequest(query=["anvil"], terms={"lang_code": "lang0020"}, size=3)).total < found.total
    assert lake.export("quads").where(F.col("line").contains("vocab#language")).count() > 100


def test_capitals_end_at_ascii_words(spark):
    """As in the SQL, a letter beyond ASCII ends a run of capitals."""
    rows = [("b", 1, i, "x", g, "z") for i, g in enumerate(["SS\u00f6 y", "\u00fcAB y", "SSo y", "_AB y", "x AB"])]
    got = baselines.layout_extract(spark.createDataFrame(rows, "book string, doc_id long, line_no int, src string, gls string, trn string"))
    assert [r["evidence"] for r in got.orderBy("line_no").collect()] == [1, 1, 0, 0, 1]


def test_broadcast_only_behind_a_count(spark, sf, monkeypatch):
    """Beyond the bound the same join is shuffled."""
    from igtlake.queries import surface

    plan = lambda q: q._jdf.queryExecution().executedPlan().toString()
    few = surface.QUERIES["op_join_broadcast"](spark, sf)
    assert "BroadcastHashJoin" in plan(few)
    monkeypatch.setattr(surface, "BROADCAST_ROWS", 10)
    threshold = spark.conf.get("spark.sql.autoBroadcastJoinThreshold")
    spark.conf.set("spark.sql.autoBroadcastJoinThreshold", "-1")
    many = surface.QUERIES["op_join_broadcast"](spark, sf)
    assert "Broadcast" not in plan(many) and sorted(many.collect()) == sorted(few.collect())
    spark.conf.set("spark.sql.autoBroadcastJoinThreshold", threshold)


def test_index_needs_no_shuffle_for_postings(spark):
    """Counts of terms come from the row itself; empty texts count as documents, without postings."""
    rows = spark.createDataFrame([("1", "b a b", "x"), ("2", "", None), ("3", "Ä a1 ä", "y y")], "id string, s string, t string")
    index = search.build_index(rows, "id", ["s", "t"])
    got = {(r["field"], r["term"], r["key"], r["tf"], r["len"]) for r in index.postings.collect()}
    assert got == {("s", "a", "1", 1, 3), ("s", "b", "1", 2, 3), ("t", "x", "1", 1, 1), ("s", "ä", "3", 2, 3), ("s", "a", "3", 1, 3), ("t", "y", "3", 2, 2)}
    assert {(r["field"], r["n"], r["avg_len"]) for r in index.fields.collect()} == {("s", 3, 2.0), ("t", 3, 1.0)}
    assert "Exchange" not in index.postings._jdf.queryExecution().executedPlan().toString()


def test_trees_climbed_in_place_equal_climbed_by_joins(spark, utterances):
    """Whole trees give what their edges give, without a shuffle; order is by position, and what hangs on nothing is left out."""
    nodes = [("u", None, "phrase", 0, None), ("w2", "u", "word", 10, "c"), ("w1", "u", "word", 2, "a-b"), ("m2", "w1", "morph", 1, "b"), ("m1", "w1", "morph", 0, None), ("x", "gone", "word", 0, "x"), ("v", None, "phrase", 0, None), ("w3", "v", "word", 0, "d")]
    kind = "node string, parent string, tier string, pos int, label string"
    rows = lambda df: sorted((r["root"], r["tier"], r["labels"]) for r in df.collect())
    trees = spark.createDataFrame([(nodes,), ([],)], f"nodes array<struct<{kind.replace(' string', ': string').replace(' int', ': int')}>>")
    got = baselines.trees_to_utterances(trees)
    assert rows(got) == rows(baselines.tiers_to_utterances(spark.createDataFrame(nodes, kind))) == [("u", "morph", [None, "b"]), ("u", "word", ["a-b", "c"]), ("v", "word", ["d"])]
    assert "Exchange" not in got._jdf.queryExecution().executedPlan().toString()
    some = utterances.limit(40).cache()
    assert rows(baselines.trees_to_utterances(baselines.to_tier_trees(some))) == rows(baselines.tiers_to_utterances(baselines.to_tiers(some)))
