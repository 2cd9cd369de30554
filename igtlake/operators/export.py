"""Representations of examples: plain JSON, linked JSON, quads, CSV tables, HTML; and their way back."""

from __future__ import annotations

from pyspark.sql import Column, DataFrame, SparkSession
from pyspark.sql import functions as F

from ..constants import ABBREVIATIONS, BASE, GLOSS_TAG, ISO3, VOCABULARY
from ..functions.mint import BOOK_FORMATS, FORMATS, utterance_url
from ..functions.tex import let
from ..sources.workspace import BROADCAST_ROWS
from .glosses import extract_abbreviations
from .langlink import vernacular_tag

PLAIN = ("book", "utt_id", "source_line", "gloss_line", "translation", "words", "lang_code", "lang_name", "labels", "concepts", "ancestors", "citation", "license")
#: Predicates of the quads, under the vocabulary (``#``-less names of the public terms aside).
TYPE = "http://www.w3.org/1999/02/22-rdf-syntax-ns#type"
LABEL = "http://www.w3.org/2000/01/rdf-schema#label"
LICENSE = "http://purl.org/dc/terms/license"
PREDICATES = {k: VOCABULARY + k for k in ("hasTier", "hasWord", "position", "translation", "language", "category", "concept", "broaderConcept", "book")} | {"type": TYPE, "label": LABEL, "license": LICENSE}
#: The columns that link out, and under which path each has its targets.
LINKS = {"category": ("labels", "category/"), "concept": ("concepts", "concept/"), "broaderConcept": ("ancestors", "concept/")}
_TEXTS, _LISTS = ("lang_code", "lang_name", "lang_iso3", "citation"), ("labels", "concepts", "ancestors")


def concept_lists(mentions: DataFrame, closure: DataFrame, *keys: str) -> DataFrame:
    """(…keys, concepts, ancestors): an example's concepts and what is above them; both are taken as they are, so blacklists go before."""
    above = closure.groupBy("concept").agg(F.collect_set("ancestor").alias("up"))  # a row a concept
    above = F.broadcast(above) if above.count() <= BROADCAST_ROWS else above
    own = mentions.select(*keys, "concept").join(above, "concept", "left")
    return own.groupBy(*keys).agg(F.array_sort(F.collect_set("concept")).alias("concepts"), F.array_sort(F.array_distinct(F.flatten(F.collect_set(F.coalesce("up", F.array().cast("array<string>")))))).alias("ancestors"))


def enrich_rows(linked: DataFrame, languoids: DataFrame, books: DataFrame) -> DataFrame:
    """Linked examples with ``lang_code``, ``lang_name``, known category ``labels`` and the book's ``license``: all but their concepts.

    Names and licences are broadcast behind a count, so that lines stay where they are.
    """
    known = set(ABBREVIATIONS)
    names = languoids.select(F.col("code").alias("lang_code"), F.col("name").alias("lang_name"))
    labels = F.array_sort(F.array_distinct(F.filter(extract_abbreviations(F.col("gloss_line")), lambda x: x.isin(list(known)))))
    df = linked.withColumn("lang_code", F.col("lang.code")).withColumn("labels", labels).join(F.broadcast(names) if names.count() <= BROADCAST_ROWS else names, "lang_code", "left")
    rights = books.select("book", "license").dropDuplicates(["book"])
    return df.join(F.broadcast(rights) if rights.count() <= BROADCAST_ROWS else rights, "book", "left")


def enrich(linked: DataFrame, languoids: DataFrame, mentions: DataFrame, closure: DataFrame, books: DataFrame, *, unique: bool = False) -> DataFrame:
    """``enrich_rows`` with ``concepts`` and ``ancestors``, put together by concept sets within the example.

    With ``unique`` there is one example for each (book, utt_id), its first, and mentions bear
    the ID: the join then has the key by which repeats were found, and moves no line again.
    """
    at, by = ["book", "doc_id", "ordinal"], ["book", "utt_id"]
    per = concept_lists(mentions, closure, *at, *(["utt_id"] if unique else []))
    df = enrich_rows(linked, languoids, books)
    if unique:  # a repeat's mentions are not the first one's
        first = per.groupBy(*by).agg(F.min_by(F.struct("doc_id", "ordinal", "concepts", "ancestors"), F.struct("doc_id", "ordinal")).alias("m"))
        same = (F.col("m.doc_id") == F.col("doc_id")) & (F.col("m.ordinal") == F.col("ordinal"))
        df = df.join(first, by, "left").withColumns({c: F.when(same, F.col(f"m.{c}")) for c in ("concepts", "ancestors")}).drop("m")
    else:
        df = df.join(per, at, "left")
    return export_columns(df)


def export_columns(utterances: DataFrame) -> DataFrame:
    """Fills the columns that exports name, where there are none: texts with nulls, lists with empty ones."""
    df = utterances
    for c in _TEXTS:
        if c not in df.columns:
            df = df.withColumn(c, F.lit(None).cast("string"))
    for c in _LISTS:
        empty = F.array().cast("array<string>")
        df = df.withColumn(c, F.coalesce(c, empty) if c in df.columns else empty)
    return df if "license" in df.columns else df.withColumn("license", F.lit("CC-BY-4.0"))


def to_plain_json(utterances: DataFrame, keep: tuple[str, ...] = ()) -> DataFrame:
    """(book, utt_id, json), and what else of a row is to be kept, as in the other forms."""
    df = export_columns(utterances)
    return df.select("book", "utt_id", F.to_json(F.struct(*PLAIN)).alias("json"), *keep)


def _uri(book: Column, utt: Column) -> Column:
    return utterance_url(book, utt)


def target(kind: str, value: Column) -> Column:
    """The address of a language, category or concept; blanks become underscores."""
    path = "languoid/" if kind == "language" else LINKS[kind][1]
    return F.concat(F.lit(BASE + path), F.replace(value, F.lit(" "), F.lit("_")))


def _targets(kind: str, c: Column) -> Column:
    return F.transform(c, lambda v: F.struct(target(kind, v).alias("@id")))


def _links(s: Column, kind: str, c: Column) -> Column:
    """Quads from ``s`` to each target of a list."""
    return F.transform(c, lambda v: _quad(s, PREDICATES[kind], target(kind, v)))


def _named(refs: Column, path: str) -> Column:
    """What the addresses under ``path`` name."""
    return F.transform(refs, lambda v: F.replace(F.substr(v["@id"], F.lit(len(BASE + path) + 1)), F.lit("_"), F.lit(" ")))


def _stated(s: Column, kind: str, refs: Column) -> Column:
    return F.transform(refs, lambda v: _quad(s, PREDICATES[kind], v["@id"]))


def to_linked_json(utterances: DataFrame, keep: tuple[str, ...] = ()) -> DataFrame:
    """Expanded form: absolute property names, so no context is looked up."""
    df = export_columns(utterances)
    p, uri = PREDICATES, _uri(F.col("book"), F.col("utt_id"))
    value = lambda c, lang: F.array(F.struct(c.alias("@value"), lang.alias("@language")))
    tag = vernacular_tag(F.col("lang_iso3"), F.col("lang_code"))
    words = F.transform("words", lambda w: F.struct(
        F.concat(uri, F.lit("#w"), w["pos"].cast("string")).alias("@id"), F.array(F.struct(w["pos"].alias("@value"))).alias(p["position"]),
        F.array(F.struct(w["form"].alias("@value"), tag.alias("@language")), F.struct(w["gloss"].alias("@value"), F.lit(GLOSS_TAG).alias("@language"))).alias(LABEL),
    ))
    tier = F.array(F.struct(F.concat(uri, F.lit("#tier")).alias("@id"), F.array(F.lit(VOCABULARY + "WordTier")).alias("@type"), words.alias(p["hasWord"])))
    links = [_targets(k, F.col(c)).alias(p[k]) for k, (c, _) in LINKS.items()]
    body = F.struct(
        uri.alias("@id"), F.array(F.lit(VOCABULARY + "Utterance")).alias("@type"), tier.alias(p["hasTier"]), value(F.col("translation"), F.lit("en")).alias(p["translation"]),
        F.when(F.col("lang_code").isNotNull(), _targets("language", F.array("lang_code"))).alias(p["language"]), *links,
        F.array(F.struct(F.concat(F.lit(BASE), "book").alias("@id"))).alias(p["book"]), F.array(F.struct(F.col("license").alias("@value"))).alias(LICENSE),
    )
    return df.select("book", "utt_id", F.to_json(body).alias("json"), *keep)


def _quad(s: Column, pred: str, o: Column, lang: Column | None = None, kind: str = "iri") -> Column:
    return F.struct(s.alias("s"), F.lit(pred).alias("p"), o.alias("o"), (F.lit(None).cast("string") if lang is None else lang).alias("o_lang"), F.lit(kind).alias("o_kind"))


def graph() -> Column:
    """The graph that a book's quads are in."""
    return F.concat(F.lit(BASE), "book")


def to_quads(utterances: DataFrame) -> DataFrame:
    """(s, p, o, o_lang, o_kind, g): six fixed quads an utterance, four a word, and one for each link."""
    df = export_columns(utterances)
    return df.select(F.explode(quads_of()).alias("q"), graph().alias("g")).select("q.*", "g")


def quads_of() -> Column:
    """An utterance's quads as a list, from the columns that exports name; its graph aside."""
    uri = _uri(F.col("book"), F.col("utt_id"))
    once = F.struct(uri.alias("uri"), F.concat(uri, F.lit("#tier")).alias("tier"), F.concat(uri, F.lit("#w")).alias("word"), vernacular_tag(F.col("lang_iso3"), F.col("lang_code")).alias("tag"))
    return let(once, lambda u: _quads_of(u["uri"], u["tier"], u["word"], u["tag"]))


def _quads_of(uri: Column, tier: Column, words: Column, tag: Column) -> Column:
    p = PREDICATES
    fixed = F.array(
        _quad(uri, TYPE, F.lit(VOCABULARY + "Utterance")), _quad(uri, p["hasTier"], tier), _quad(tier, TYPE, F.lit(VOCABULARY + "WordTier")),
        _quad(uri, p["translation"], F.col("translation"), F.lit("en"), "literal"), _quad(uri, p["book"], graph()), _quad(uri, LICENSE, F.col("license"), None, "literal"),
    )
    of_word = lambda w, name: F.array(
        _quad(tier, p["hasWord"], name), _quad(name, p["position"], w["pos"].cast("string"), None, "integer"),
        _quad(name, LABEL, w["form"], tag, "literal"), _quad(name, LABEL, w["gloss"], F.lit(GLOSS_TAG), "literal"),
    )
    of_words = F.flatten(F.transform("words", lambda w: let(F.concat(words, w["pos"].cast("string")), lambda name: of_word(w, name))))
    codes = F.filter(F.array("lang_code"), lambda x: x.isNotNull())
    return F.concat(fixed, of_words, _links(uri, "language", codes), _linking(uri))


def _linking(uri: Column) -> Column:
    return F.concat(*(_links(uri, k, F.col(c)) for k, (c, _) in LINKS.items()))


def link_quads_of() -> Column:
    """The last of an utterance's quads: those to its categories, concepts and ancestors."""
    return let(_uri(F.col("book"), F.col("utt_id")), _linking)


def quad_line() -> Column:
    """A quad's line in N-Quads, from its columns."""
    esc = F.replace(F.replace(F.replace(F.col("o"), F.lit("\\"), F.lit("\\\\")), F.lit('"'), F.lit('\\"')), F.lit("\n"), F.lit("\\n"))
    o = F.when(F.col("o_kind") == "iri", F.concat(F.lit("<"), "o", F.lit(">"))).when(F.col("o_lang").isNotNull(), F.concat(F.lit('"'), esc, F.lit('"@'), "o_lang")).when(F.col("o_kind") == "integer", F.concat(F.lit('"'), "o", F.lit('"^^<http://www.w3.org/2001/XMLSchema#integer>'))).otherwise(F.concat(F.lit('"'), esc, F.lit('"')))
    return F.concat(F.lit("<"), "s", F.lit("> <"), "p", F.lit("> "), o, F.lit(" <"), "g", F.lit("> ."))


def quads_to_text(quads: DataFrame) -> DataFrame:
    """N-Quads lines."""
    return quads.select(quad_line().alias("line"), "g")


def _parsed(linked: DataFrame, keep: tuple[str, ...] = ()) -> DataFrame:
    """(book, utt_id, j): linked JSON read by its schema; keys with dots and slashes are quoted there."""
    p = PREDICATES
    value, refs = "ARRAY<STRUCT<`@value`: STRING, `@language`: STRING>>", "ARRAY<STRUCT<`@id`: STRING>>"
    links = "".join(f", `{p[k]}`: {refs}" for k in ("language", *LINKS, "book"))
    schema = f"STRUCT<`@id`: STRING, `@type`: ARRAY<STRING>, `{p['hasTier']}`: ARRAY<STRUCT<`@id`: STRING, `@type`: ARRAY<STRING>, `{p['hasWord']}`: ARRAY<STRUCT<`@id`: STRING, `{p['position']}`: ARRAY<STRUCT<`@value`: INT>>, `{LABEL}`: {value}>>>>, `{p['translation']}`: {value}, `{LICENSE}`: {value}{links}>"
    return linked.select("book", "utt_id", F.from_json("json", schema).alias("j"), *keep)


def linked_json_to_utterances(linked: DataFrame, keep: tuple[str, ...] = ()) -> DataFrame:
    """(book, utt_id, translation, words, lang_code, labels, concepts, ancestors) read back from linked JSON."""
    p = PREDICATES
    j = _parsed(linked, keep)
    tier = F.col("j").getField(p["hasTier"])[0].getField(p["hasWord"])
    words = F.transform(tier, lambda w: F.struct(w[p["position"]][0]["@value"].alias("pos"), w[LABEL][0]["@value"].alias("form"), w[LABEL][1]["@value"].alias("gloss")))
    links = [_named(F.col("j").getField(p[k]), path).alias(c) for k, (c, path) in LINKS.items()]
    code = F.get(_named(F.col("j").getField(p["language"]), "languoid/"), F.lit(0))
    return j.select("book", "utt_id", F.col("j").getField(p["translation"])[0]["@value"].alias("translation"), words.alias("words"), code.alias("lang_code"), *links, *keep)


def linked_json_to_quads(linked: DataFrame) -> DataFrame:
    """The quads that linked JSON states, as ``to_quads`` gives them; nothing but the JSON and the book's name is read."""
    return linked_json_quad_lists(linked).select(F.explode("quads").alias("q"), graph().alias("g")).select("q.*", "g")


def linked_json_quad_lists(linked: DataFrame, keep: tuple[str, ...] = ()) -> DataFrame:
    """(book, utt_id, quads): the same, a list for each row."""
    p, j = PREDICATES, F.col("j")
    uri, tier = j["@id"], j.getField(p["hasTier"])[0]
    some = lambda c: F.coalesce(c, F.array().cast("array<struct<`@id`: string>>"))
    literal = lambda s, pred, v: _quad(s, pred, v["@value"], v["@language"], "literal")
    fixed = F.concat(
        F.transform(j["@type"], lambda t: _quad(uri, TYPE, t)), F.array(_quad(uri, p["hasTier"], tier["@id"])), F.transform(tier["@type"], lambda t: _quad(tier["@id"], TYPE, t)),
        F.transform(j.getField(p["translation"]), lambda v: literal(uri, p["translation"], v)), F.transform(j.getField(LICENSE), lambda v: literal(uri, LICENSE, v)),
    )
    refs = [_stated(uri, k, some(j.getField(p[k]))) for k in ("language", *LINKS, "book")]
    of_words = F.flatten(F.transform(tier.getField(p["hasWord"]), lambda w: F.concat(
        F.array(_quad(tier["@id"], p["hasWord"], w["@id"]), _quad(w["@id"], p["position"], w[p["position"]][0]["@value"].cast("string"), None, "integer")),
        F.transform(w[LABEL], lambda v: literal(w["@id"], LABEL, v)),
    )))
    return _parsed(linked, keep).select("book", "utt_id", F.concat(fixed, of_words, *refs).alias("quads"), *keep)


def to_cldf(utterances: DataFrame, books: DataFrame, keep: tuple[str, ...] = ()) -> dict[str, DataFrame]:
    """Example, language and contribution tables; word cells are joined by tabs, lists by blanks (their own blanks are underscores)."""
    df = export_columns(utterances)
    listed = lambda c: F.array_join(F.transform(c, lambda v: F.replace(v, F.lit(" "), F.lit("_"))), " ")
    examples = df.select(F.concat("book", F.lit("-"), "utt_id").alias("ID"), F.col("lang_code").alias("Language_ID"), F.col("source_line").alias("Primary_Text"), F.array_join(F.col("words.form"), "\t").alias("Analyzed_Word"), F.array_join(F.col("words.gloss"), "\t").alias("Gloss"), F.col("translation").alias("Translated_Text"), F.col("book").alias("Contribution_ID"), listed("labels").alias("Categories"), listed("concepts").alias("Concepts"), *keep)
    languages = df.where(F.col("lang_code").isNotNull()).groupBy(F.col("lang_code").alias("ID")).agg(F.min("lang_name").alias("Name"))
    return {"examples": examples, "languages": languages, "contributions": books.select(F.col("book").alias("ID"), F.col("title").alias("Name"), F.col("license").alias("License"))}


def cldf_metadata() -> str:
    """The descriptor of the tables."""
    import json

    cell = lambda name, **k: {"name": name, **k}
    tables = [
        {"url": "examples.csv", "tableSchema": {"primaryKey": ["ID"], "columns": [cell("ID"), cell("Language_ID"), cell("Primary_Text"), cell("Analyzed_Word", separator="\t"), cell("Gloss", separator="\t"), cell("Translated_Text"), cell("Contribution_ID"), cell("Categories", separator=" "), cell("Concepts", separator=" ")], "foreignKeys": [{"columnReference": ["Language_ID"], "reference": {"resource": "languages.csv", "columnReference": ["ID"]}}]}},
        {"url": "languages.csv", "tableSchema": {"primaryKey": ["ID"], "columns": [cell("ID"), cell("Name")]}},
        {"url": "contributions.csv", "tableSchema": {"primaryKey": ["ID"], "columns": [cell("ID"), cell("Name"), cell("License")]}},
    ]
    return json.dumps({"@context": "http://www.w3.org/ns/csvw", "dialect": {"commentPrefix": None}, "tables": tables})


def from_cldf(examples: DataFrame, keep: tuple[str, ...] = ()) -> DataFrame:
    """Utterances from an example table; the inverse of ``to_cldf``."""
    forms, glosses = F.split("Analyzed_Word", "\t"), F.split("Gloss", "\t")
    words = F.transform(F.arrays_zip(forms.alias("form"), glosses.alias("gloss")), lambda x, i: F.struct((i + 1).alias("pos"), x["form"].alias("form"), x["gloss"].alias("gloss")))
    return examples.select(F.col("Contribution_ID").alias("book"), F.element_at(F.split("ID", "-"), -1).alias("utt_id"), F.col("Primary_Text").alias("source_line"), F.col("Translated_Text").alias("translation"), words.alias("words"), *keep)


def cldf_views(spark: SparkSession, tables: dict[str, DataFrame]) -> None:
    for name, df in tables.items():
        df.createOrReplaceTempView(f"cldf_{name}")


def escape_html(c: Column) -> Column:
    return F.replace(F.replace(F.replace(F.replace(c, F.lit("&"), F.lit("&amp;")), F.lit("<"), F.lit("&lt;")), F.lit(">"), F.lit("&gt;")), F.lit('"'), F.lit("&quot;"))


def to_html(utterances: DataFrame) -> DataFrame:
    df = export_columns(utterances)
    cells = F.array_join(F.transform("words", lambda w: F.concat(F.lit('<td><span class="s">'), escape_html(w["form"]), F.lit('</span><br><span class="g">'), escape_html(w["gloss"]), F.lit("</span></td>"))), "")
    page = F.concat(F.lit('<article id="'), "utt_id", F.lit('"><table><tr>'), cells, F.lit("</tr></table><p>"), escape_html(F.col("translation")), F.lit('</p><footer><a href="'), utterance_url(F.col("book"), F.col("utt_id"), "json"), F.lit('">'), "book", F.lit("</a> "), "license", F.lit("</footer></article>"))
    return df.select("book", "utt_id", page.alias("html"))


def snapshot_diff(a: DataFrame, b: DataFrame) -> DataFrame:
    """Rows of one snapshot that the other lacks: (side, …)."""
    return a.exceptAll(b).withColumn("side", F.lit("only_a")).unionByName(b.exceptAll(a).withColumn("side", F.lit("only_b")))


def resolve_utterance(utterances: DataFrame, book: str, utt_id: str, ending: str) -> DataFrame:
    """(format, body) of one utterance; an unknown ending gives an error row."""
    one = utterances.where((F.col("book") == book) & (F.col("utt_id") == utt_id))
    if ending == "htm":
        return to_html(one).select(F.lit(FORMATS[ending]).alias("format"), F.col("html").alias("body"))
    if ending == "json":
        return to_plain_json(one).select(F.lit(FORMATS[ending]).alias("format"), F.col("json").alias("body"))
    if ending == "jsonld":
        return to_linked_json(one).select(F.lit(FORMATS[ending]).alias("format"), F.col("json").alias("body"))
    if ending == "nq":
        return quads_to_text(to_quads(one)).select(F.lit(FORMATS[ending]).alias("format"), F.col("line").alias("body"))
    return utterances.sparkSession.createDataFrame([("error", f"unknown ending: {ending}")], "format string, body string")


def resolve_book(utterances: DataFrame, book: str, ending: str = "") -> DataFrame:
    """Without an ending a redirect to the landing page; with one the list of the book's examples."""
    if not ending:
        return utterances.sparkSession.createDataFrame([("redirect", f"{BASE}landing/{book}")], "format string, body string")
    if ending not in BOOK_FORMATS:
        return utterances.sparkSession.createDataFrame([("error", f"unknown ending: {ending}")], "format string, body string")
    url = utterance_url(F.col("book"), F.col("utt_id"), "htm" if ending == "htm" else "jsonld")
    return utterances.where(F.col("book") == book).select(F.lit("html" if ending == "htm" else "ldjson").alias("format"), url.alias("body"))


def iso3_of(lang: Column) -> Column:
    return F.create_map(*[F.lit(x) for kv in ISO3.items() for x in kv])[lang]
