from pyspark.sql import functions as F

from igtlake.functions import tex
from igtlake.functions.mint import audit_ids, dedup, mint_id
from igtlake.functions.udf import strip_nested
from igtlake.operators import extract as ex
from igtlake.operators.glosses import extract_abbreviations
from igtlake.queries.base import ledger
from igtlake.sources import corpus


def files(spark, *contents):
    return spark.createDataFrame([("b", i, f"b/{i}.tex", c) for i, c in enumerate(contents)], "book string, doc_id long, path string, content string")


def one(spark, column, text):
    return spark.createDataFrame([(text,)], "c string").select(column.alias("r")).first()["r"]


def kamang():
    """The worked example, put together from its fields."""
    source, gloss = ["Muut=ak", "nung", "iduka."], ["citrus=\\textsc{def}", "\\textsc{pl}", "sweet"]
    return "\\langinfo{Kamang}{}{Schapper, fieldnotes} \\\\\n\\gll " + " ".join(source) + " \\\\\n " + " ".join(gloss) + " \\\\\n\\glt `The citrus fruits are sweet.'\n"


def test_worked_example(spark):
    row = ex.extract_examples(files(spark, kamang())).first()
    assert row["utt_id"] == "cb9806ea53" and row["lang_name_raw"] == "Kamang"
    assert [(w["form"], w["gloss"]) for w in row["words"]] == [("Muut=ak", "citrus=DEF"), ("nung", "PL"), ("iduka.", "sweet")]
    assert row["translation"] == "The citrus fruits are sweet."


def verdicts(spark, *contents, **k):
    return [r["verdict"] for r in ex.judge(files(spark, *contents), ex.ExtractOptions(**k)).orderBy("doc_id", "ordinal").collect()]


def test_missing_parts(spark):
    assert verdicts(spark, "\\gll a b \\\\\n c d \\\\\n\n") == ["no_translation"]
    assert verdicts(spark, "The command \\gll is nice.\n") == ["no_gloss_line"]
    assert verdicts(spark, "\\gll a b \\\\\n c \\\\\n\\glt `x'\n") == ["count_mismatch"]
    assert verdicts(spark, "% \\gll a b \\\\\n% c d \\\\\n% \\glt `x'\n") == ["commented"]
    assert verdicts(spark, "% \\gll a b \\\\\n% c d \\\\\n% \\glt `x'\n", keep_commented=True) == ["retained"]
    assert verdicts(spark, "\\glll a b \\\\\n a b \\\\\n c d \\\\\n\\glt `x'\n") == []
    assert verdicts(spark, "\\glll a b \\\\\n a b \\\\\n c d \\\\\n\\glt `x'\n", tiers=3) == ["retained"]
    assert verdicts(spark, "") == []


def test_long_passage_is_judged_like_others(spark):
    line = "abcdefg " * 10_000
    row = ex.judge(files(spark, f"\\gll {line}\\\\\n {line}\\\\\n\\glt `x'\n")).first()
    assert row["verdict"] == "retained" and len(row["source_tokens"]) == len(row["gloss_tokens"]) == 10_000


def test_comment_and_escaped_per_cent(spark):
    text = "\\gll a b \\\\ % a remark\n 5\\% d \\\\\n\\glt `x'\n"
    row = ex.judge(files(spark, text)).first()
    assert row["verdict"] == "retained" and row["gloss_tokens"] == ["5%", "d"]


def test_two_examples_without_blank_line(spark):
    assert verdicts(spark, kamang() + kamang()) == ["retained", "retained"]


def test_group_braces(spark):
    text = "\\gll a b \\\\\n {c also} d \\\\\n\\glt `x'\n"
    assert verdicts(spark, text) == ["count_mismatch"]
    row = ex.judge(files(spark, text), ex.ExtractOptions(group_braces=True)).first()
    assert row["verdict"] == "retained" and row["gloss_tokens"] == ["c also", "d"]


def test_strip_markup(spark):
    c = F.col("c")
    assert one(spark, tex.strip_markup(c), "\\textbf{\\textit{a}}\\footnote{b {c} d} e~f") == "a e f"
    assert one(spark, tex.strip_markup(c), "x-\\textsc{3sg}.\\textsc{nom}") == "x-3SG.NOM"
    assert one(spark, tex.strip_markup(c, smallcaps="keep"), "x-\\textsc{3sg}") == "x-3sg"
    assert one(spark, tex.strip_markup(c), "\\'{e}\\^o") == "éô"
    assert one(spark, tex.strip_markup(c), "5\\% \\& \\_") == "5% & _"
    four = "\\textbf{" * 4 + "a" + "}" * 4
    assert one(spark, tex.strip_markup(c), four) == "a"


def test_nesting_of_any_depth(spark):
    c = F.col("c")
    both = lambda text, **k: tuple(one(spark, tex.stripped(c, **k), text))
    assert both("one\\footnote{a {b {c {d {e {f}}}}}} two") == ("one two", False)
    assert both("\\textbf{" * 30 + "a" + "}" * 30) == ("a", False)
    assert both("x \\footnote{" + "{" * 50 + "y" + "}" * 50 + "} z") == ("x z", False)
    assert both("\\textsc{" * 9 + "pl" + "}" * 9) == ("PL", False)
    assert both("a {b c")[1] and both("a b} c") == ("a b c", True)  # unbalanced
    assert both("a \\unknown{b} c") == ("a b c", True)
    assert both("5\\% \\& \\textbackslash x") == ("5% & \\x", False)
    row = ex.judge(files(spark, "\\gll a\\footnote{b {c {d {e {f}}}}} g \\\\\n h i \\\\\n\\glt `x'\n")).first()
    assert (row["verdict"], row["source_tokens"], row["residue"]) == ("retained", ["a", "g"], False)
    assert ex.judge(files(spark, "\\gll a {b \\\\\n c d \\\\\n\\glt `x'\n")).first()["residue"]


def test_deep_nesting_in_pandas():
    import pandas as pd

    deep = "\\textbf{" * 9 + "a" + "}" * 9
    assert strip_nested(pd.Series([deep, None])).tolist() == ["a", None]


def test_tokenize_empty_has_no_tokens(spark):
    assert one(spark, tex.tokenize(F.col("c")), "") == []
    assert one(spark, tex.tokenize(F.col("c")), " a  b ") == ["a", "b"]


def test_clean_translation(spark):
    c = tex.clean_translation(F.col("c"))
    assert one(spark, c, "`They don't see.'").asDict() == {"text": "They don't see.", "source_note": None}
    assert one(spark, c, "``Yes.'' (Smith 2001)").asDict() == {"text": "Yes.", "source_note": "Smith 2001"}


def test_labels(spark):
    assert one(spark, extract_abbreviations(F.col("c")), "citrus=DEF PL x-3SG.NOM a1 B") == ["DEF", "PL", "3", "SG", "NOM", "B"]


def test_rendered_classes_at_sf0_01(spark):
    got = {r["verdict"]: r["count"] for r in ledger(spark, "/root/testdata/sf0.01").groupBy("verdict").count().collect()}
    assert got == {"retained": 6094, "count_mismatch": 462 + 481, "commented": 455, "no_gloss_line": 470, "no_translation": 459 + 458}


def test_invariant_equal_tiers(spark, sf):
    rows = ex.examples_of(ledger(spark, sf))
    assert rows.where((F.size("words") != F.col("n_words")) | F.exists("words", lambda w: w["form"].isNull() | w["gloss"].isNull())).isEmpty()


def test_files_in_any_order_give_the_same_ids(spark, sf):
    f = corpus.typeset(spark, sf).limit(20)
    a = {(r[0], r[1]) for r in ex.extract_examples(f).select("book", "utt_id").collect()}
    b = {(r[0], r[1]) for r in ex.extract_examples(f.orderBy(F.desc("doc_id"))).select("book", "utt_id").collect()}
    assert a == b


def test_dedup_and_audit(spark):
    rows = spark.createDataFrame([("b", "x", 2, 0), ("b", "x", 1, 5), ("b", "y", 1, 1)], "book string, source_line string, doc_id long, ordinal int").withColumn("utt_id", mint_id(F.col("source_line")))
    kept = {r["source_line"]: (r["doc_id"], r["n_repeats"]) for r in dedup(rows).collect()}
    assert kept == {"x": (1, 2), "y": (1, 1)}
    assert audit_ids(rows, 10).first().asDict() == {"n_rows": 3, "n_ids": 2, "repeats": 1, "collisions": 0}
    assert audit_ids(rows, 0).first()["collisions"] == 1


def test_plan_is_native_and_shuffles_once(spark, sf):
    plan = ex.extract_examples(corpus.typeset(spark, sf))._jdf.queryExecution().executedPlan().toString()
    assert "Python" not in plan and "Arrow" not in plan
    assert plan.count("REPARTITION_BY_NUM") == 1 and plan.count("ENSURE_REQUIREMENTS") == 1  # the first only as this input has one split


def test_morphemes(spark):
    words = spark.createDataFrame([("b", "u", 1, 0, 1, "muut=ak", "citrus=DEF"), ("b", "u", 1, 0, 2, "a-b", "c")], "book string, utt_id string, doc_id long, ordinal int, pos int, form string, gloss string")
    got = [(r["pos"], r["form"], r["gloss"], r["mark"], r["segmented"]) for r in ex.morpheme_tier(words).orderBy("pos", "sub").collect()]
    assert got == [(1, "muut", "citrus", "", True), (1, "ak", "DEF", "=", True), (2, "a-b", "c", "", False)]


def test_two_commands_in_one_line(spark):
    line = "\\gll a \\\\ b \\\\ \\glt `x' \\gll c \\\\ d \\\\ \\glt `y'\n"
    rows = ex.judge(files(spark, line)).orderBy("ordinal").collect()
    assert [(r["verdict"], r["source_tokens"], r["translation"]) for r in rows] == [("retained", ["a"], "x"), ("retained", ["c"], "y")]


def test_variants_counted_together_equal_judged_apart(spark, sf):
    """Every way of stripping and splitting is shared, and none changes a count; each command's passages are cut out once."""
    from igtlake.queries.paper import VARIANTS

    files = corpus.typeset(spark, sf).where("doc_id < 40")
    variants = {name: ex.ExtractOptions(**k) for name, k in VARIANTS.items()} | {"both": ex.ExtractOptions(group_braces=True, translation_commands=("glt", "trans"), keep_commented=True)}
    found = ex.count_retained(files, variants)
    assert {r["variant"]: r["retained"] for r in found.collect()} == {name: ex.judge(files, o).where("verdict = 'retained'").count() for name, o in variants.items()}
    assert found._jdf.queryExecution().optimizedPlan().toString().count("posexplode") == len({o.tiers for o in variants.values()})


def test_files_are_typeset_once(spark, sf):
    """The test for the command stands on the typeset text, not on a second copy of the typesetting."""
    plan = ex.locate_passages(corpus.typeset(spark, sf))._jdf.queryExecution().optimizedPlan().toString()
    assert plan.count("\\chapter{Examples") == 1


def test_variants_are_counted_in_one_pass(spark, sf):
    """Files are typeset and read once for both commands; where options find other passages, tiers or words, each has its own."""
    from igtlake.queries.paper import VARIANTS, extraction_ablation

    plan = extraction_ablation(spark, sf)._jdf.queryExecution().optimizedPlan().toString()
    assert plan.count("\\chapter{Examples") == 1
    two, three = "\\gll a b \\\\\n c d \\\\\n\\glt `x'\n", "\\glll a b \\\\\n a b \\\\\n c d \\\\\n\\glt `x'\n"
    odd = ["\\gll a b \\\\\n c d \\\\\n" + three, three + two, two + "\n \t\n" + three, "% " + two.replace("\n", "\n% "), "\\gll a b \\\\\n {c also} d \\\\\n\\trans `x'\n"]
    odd += ["\\gll \\'e{x y} b \\\\\n c d e \\\\\n\\glt `x' \\trans `y'\n", "\\gll a\\_{x y} b \\\\\n c d \\\\\n\\trans `y' \\glt `x'\n", "\\gll a \\\\ b \\\\ \\glt `x' \\glll c \\\\ c \\\\ d \\\\ \\glt `y'\n", "\\gll a \\glt \\\\ b \\trans `x'\n", "", "\\gll"]
    variants = {name: ex.ExtractOptions(**k) for name, k in VARIANTS.items()} | {"all": ex.ExtractOptions(tiers=3, group_braces=True, smallcaps="keep", translation_commands=("trans",))}
    got = {r["variant"]: r["retained"] for r in ex.count_retained(files(spark, *odd), variants).collect()}
    assert got == {name: ex.judge(files(spark, *odd), o).where("verdict = 'retained'").count() for name, o in variants.items()}
    assert len(set(got.values())) > 2
