"""Baselines: layout guessing, parallel pairs, tier XML, field markers, tier trees; corpora put together."""

from __future__ import annotations

from pyspark.sql import Column, DataFrame
from pyspark.sql import functions as F

from ..sources.workspace import Workspace

RATINGS = ("highest", "high", "auto", "low")


def layout_extract(triples: DataFrame) -> DataFrame:
    """(book, doc_id, line_no, evidence, rating) of three adjacent plain lines (src, gls, trn), without markup.

    Evidence: equal word counts (2), gloss-like marks or capitals in the second line (1), a
    quoted third line (1). Four or more is highest, three high, two auto, less low. Capitals
    stand between ASCII word ends, in any release of Java: ``\\b`` alone follows Unicode in some.
    """
    n = lambda c: F.size(F.split(c, " "))
    points = 2 * (n("src") == n("gls")).cast("int") + F.col("gls").rlike(r"\p{L}[-=.]\p{L}|(?<![0-9A-Za-z_])[A-Z]{2,}(?![0-9A-Za-z_])").cast("int") + F.col("trn").rlike(r"^['\"`‘“]").cast("int")
    df = triples.withColumn("evidence", points)
    rating = F.when(F.col("evidence") >= 4, "highest").when(F.col("evidence") == 3, "high").when(F.col("evidence") == 2, "auto").otherwise("low")
    return df.select("book", "doc_id", "line_no", "evidence", rating.alias("rating"))


def natural_ledger(triples: DataFrame) -> DataFrame:
    """The equal-count filter on plain triples, as a ledger of verdicts."""
    same = F.size(F.split("src", " ")) == F.size(F.split("gls", " "))
    return triples.select("book", "doc_id", F.col("line_no").alias("ordinal"), F.when(same, "retained").otherwise("count_mismatch").alias("verdict"))


def parallel_pairs(conversations: DataFrame) -> DataFrame:
    """(conv_id, turn, source_line, translation): a user's turn and the assistant's that follows it."""
    user = conversations.where("role = 'user'").select("conv_id", "turn", F.col("text").alias("source_line"))
    answer = conversations.where("role = 'assistant'").select("conv_id", (F.col("turn") - 1).alias("turn"), F.col("text").alias("translation"))
    return user.join(answer, ["conv_id", "turn"])


#: Tags of the three naming habits of tier XML that are read and written.
PROFILES = {"plain": ("phrase", "word", "form", "gloss", "free"), "tiered": ("ref", "w", "tx", "ge", "ft"), "long": ("utterance", "wordform", "surface", "annotation", "translation")}


def to_tiers_xml(source: Column, gloss: Column, translation: Column, profile: str) -> Column:
    """One utterance as tier XML."""
    top, word, form, ge, free = PROFILES[profile]
    esc = lambda c: F.replace(F.replace(F.replace(c, F.lit("&"), F.lit("&amp;")), F.lit("<"), F.lit("&lt;")), F.lit(">"), F.lit("&gt;"))
    el = lambda name, c: F.concat(F.lit(f"<{name}>"), c, F.lit(f"</{name}>"))
    words = F.array_join(F.zip_with(F.split(source, " "), F.split(gloss, " "), lambda a, b: el(word, F.concat(el(form, esc(a)), el(ge, esc(b))))), "")
    return el(top, F.concat(words, el(free, esc(translation))))


def from_tiers_xml(rows: DataFrame, xml: str, profile: str) -> DataFrame:
    """Adds source_line, gloss_line, translation and ``ok``; what doesn't parse or has unequal tiers is not ok."""
    _, word, form, ge, free = PROFILES[profile]
    schema = f"STRUCT<`{word}`: ARRAY<STRUCT<`{form}`: STRING, `{ge}`: STRING>>, `{free}`: STRING>"
    df = rows.withColumn("x", F.from_xml(F.col(xml), schema, {"mode": "PERMISSIVE"}))
    words = F.col(f"x.{word}")
    ok = F.coalesce((F.size(words) > 0) & ~F.exists(words, lambda w: w[form].isNull() | w[ge].isNull()), F.lit(False))
    return df.withColumn("source_line", F.array_join(F.transform(words, lambda w: w[form]), " ")).withColumn("gloss_line", F.array_join(F.transform(words, lambda w: w[ge]), " ")).withColumn("translation", F.col(f"x.{free}")).withColumn("ok", ok).drop("x")


def to_markers(source: Column, morphemes: Column, gloss: Column, translation: Column) -> Column:
    """A record of field-marker lines."""
    return F.concat(F.lit("\\tx "), source, F.lit("\n\\mb "), morphemes, F.lit("\n\\ge "), gloss, F.lit("\n\\ft "), translation)


def from_markers(record: Column) -> Column:
    """map<marker, text> of a record; the last of repeated markers wins."""
    lines = F.filter(F.split(record, "\n"), lambda x: x.rlike(r"^\\[a-z]+ "))
    keys = F.transform(lines, lambda x: F.regexp_extract(x, r"^\\([a-z]+) ", 1))
    pairs = F.arrays_zip(keys.alias("k"), F.transform(lines, lambda x: F.regexp_extract(x, r"^\\[a-z]+ (.*)$", 1)).alias("v"))
    return F.map_from_entries(F.filter(F.transform(pairs, lambda p, i: F.struct(F.concat(p["k"], F.lit("")).alias("k"), p["v"].alias("v"))), lambda p: p["k"] != ""))


def to_tiers(utterances: DataFrame) -> DataFrame:
    """The trees of ``to_tier_trees``, one row a node."""
    return to_tier_trees(utterances).select(F.inline("nodes"))


def to_tier_trees(utterances: DataFrame) -> DataFrame:
    """The elaborate model of an example: (nodes), the list of (node, parent, tier, pos, label) of a tree of tiers.

    Under the phrase stand its words; under a word its gloss, and its morphemes with a gloss
    each where form and gloss are cut alike. ``pos`` orders the nodes of one tier under one parent.
    """
    u = F.concat_ws("/", "book", "utt_id")
    none = F.lit(None).cast("string")
    node = lambda key, parent, tier, pos, label: F.struct(key.alias("node"), parent.alias("parent"), F.lit(tier).alias("tier"), pos.cast("int").alias("pos"), label.alias("label"))
    words = lambda w: F.concat(F.col("u"), F.lit("#w"), w["pos"].cast("string"))

    def under(w: Column) -> Column:
        fs, gs, key = F.split(w["form"], "[-=]"), F.split(w["gloss"], "[-=]"), words(w)
        pieces = F.flatten(F.transform(F.arrays_zip(fs.alias("f"), gs.alias("g")), lambda x, i: F.array(
            node(F.concat(key, F.lit("m"), i.cast("string")), key, "morph", i, x["f"]), node(F.concat(key, F.lit("m"), i.cast("string"), F.lit("g")), F.concat(key, F.lit("m"), i.cast("string")), "morph_gloss", i, x["g"]))))
        own = F.array(node(key, F.col("u"), "word", w["pos"], w["form"]), node(F.concat(key, F.lit("g")), key, "word_gloss", w["pos"], w["gloss"]))
        return F.concat(own, F.when(F.size(fs) == F.size(gs), pieces).otherwise(F.slice(pieces, 1, 0)))

    top = F.array(node(F.col("u"), none, "phrase", F.lit(0), none))
    return utterances.select(u.alias("u"), "words").select(F.concat(top, F.flatten(F.transform("words", under))).alias("nodes"))


def tiers_to_utterances(edges: DataFrame) -> DataFrame:
    """Any number of tiers as a tree (node, parent, tier, pos, label) to (root, tier, labels): each tier's labels below each root, in order.

    The tree is climbed level by level, as many joins as it is deep; each level is written,
    and paths of positions order the labels.
    """
    ws = Workspace(edges.sparkSession, "tiers")
    edges = ws.keep(edges.select("node", "parent", "tier", "pos", "label"), "edges")
    below = edges.where("parent is not null").select(F.col("parent").alias("at"), "node", "tier", "pos", "label")
    level = edges.where("parent is null").select(F.col("node").alias("root"), "node", F.array().cast("array<int>").alias("path"))
    out, depth = None, 0
    while True:
        step = level.select("root", "path", F.col("node").alias("at")).join(below, "at").select("root", "node", F.concat("path", F.array("pos")).alias("path"), "tier", "label")
        step = ws.keep(step, f"level{depth}")
        if step.isEmpty():
            break
        out, level, depth = step if out is None else out.unionByName(step), step, depth + 1
    found = step if out is None else out
    return found.groupBy("root", "tier").agg(F.transform(F.array_sort(F.collect_list(F.struct("path", "label"))), lambda x: x["label"]).alias("labels"))


def trees_to_utterances(trees: DataFrame) -> DataFrame:
    """As ``tiers_to_utterances``, of trees that are whole in their rows (nodes): each is climbed in place and nothing is shuffled or written.

    What no root leads to is in no tier, as there. One Arrow function, as native expressions have no look-up by node.
    """
    import pyarrow as pa

    trees.sparkSession.conf.set("spark.sql.execution.arrow.maxBytesPerBatch", str(8 << 20))  # trees of long lines are large

    def climb(node, parent, tier, pos, label):
        below: dict = {}
        for i, above in enumerate(parent):
            if above is not None:
                below.setdefault(above, []).append(i)
        for r, above in enumerate(parent):
            if above is None:
                found: dict = {}
                level = [(node[r], ())]
                while level:
                    step = []
                    for at, path in level:
                        for i in below.get(at, ()):
                            here = (*path, pos[i])
                            step.append((node[i], here))
                            found.setdefault(tier[i], []).append((here, label[i] is not None, label[i] or "", label[i]))
                    level = step
                for name, rows in found.items():
                    yield node[r], name, [x[3] for x in sorted(rows, key=lambda x: x[:3])]

    def run(batches):
        schema = pa.schema([("root", pa.string()), ("tier", pa.string()), ("labels", pa.list_(pa.string()))])
        for batch in batches:
            lists = batch.column(0)
            starts, flat = lists.offsets.to_pylist(), lists.values
            node, parent, tier, pos, label = (flat.field(c).to_pylist() for c in ("node", "parent", "tier", "pos", "label"))
            out = [x for a, b in zip(starts, starts[1:], strict=False) for x in climb(node[a:b], parent[a:b], tier[a:b], pos[a:b], label[a:b])]
            yield pa.RecordBatch.from_arrays([pa.array(c, f.type) for c, f in zip(zip(*out, strict=True) if out else ([], [], []), schema, strict=True)], schema=schema)

    return trees.select("nodes").mapInArrow(run, "root string, tier string, labels array<string>")


def merge_corpora(corpora: dict[str, DataFrame], allowed: list[str] | None = None) -> DataFrame:
    """Corpora put together by column names, tagged, and filtered by licence."""
    out = None
    for tag, df in corpora.items():
        df = df.withColumn("corpus", F.lit(tag))
        out = df if out is None else out.unionByName(df, allowMissingColumns=True)
    return license_filter(out, allowed) if allowed else out


def license_filter(df: DataFrame, allowed: list[str]) -> DataFrame:
    return df.where(F.col("license").isin(allowed))


#: A replacement character, UTF-8 read as Latin-1, control characters.
ENCODING_DAMAGE = "�|[ÂÃ][\u0080-¿]|[\\x00-\\x08\\x0b\\x0c\\x0e-\\x1f\\x7f]"


def encoding_issues(c: Column) -> Column:
    """Places in a text that look like damaged encoding."""
    return F.regexp_count(c, F.lit(ENCODING_DAMAGE)).cast("long")


def addressable_ratio(df: DataFrame, book: str = "book", utt: str = "utt_id") -> DataFrame:
    """Share of sentences that have an address."""
    return df.agg(F.round(F.try_divide(F.count_if(F.col(book).isNotNull() & F.col(utt).isNotNull()), F.count(F.lit(1))), 6).alias("addressable"))
