"""Concepts: recognition on the translation, blacklists, climbing the hierarchy, counts."""

from __future__ import annotations

from dataclasses import dataclass

from pyspark.sql import Column, DataFrame, SparkSession
from pyspark.sql import functions as F

from ..constants import ANCESTOR_BLACKLIST, ANCESTOR_BLACKLIST_PREFIXES, MENTION_BLACKLIST, MISUSE_EDGES, NOUN_CLASS, TITLE_CONCEPTS, UPPER_CHAIN
from ..sources.io import load
from ..sources.workspace import BROADCAST_ROWS, Workspace


@dataclass(frozen=True)
class ConceptOptions:
    max_ngram: int = 3
    mention_blacklist: bool = True
    ancestor_blacklist: bool = True
    hierarchy: bool = True
    prune: str = "hide"
    max_depth: int = 32


def gazetteer(spark: SparkSession, sf_dir: str) -> DataFrame:
    """(surface, concept): part names, their nouns and adjectives, and titles that look like common words."""
    names = load(spark, sf_dir, "part").select("p_name").distinct()
    words = names.select(F.split("p_name", " ").alias("w"))
    nouns = words.select(F.element_at("w", 2).alias("s")).distinct().select("s", F.col("s").alias("c"))
    adjectives = words.select(F.element_at("w", 1).alias("s")).distinct().select("s", F.concat(F.lit("class:"), "s").alias("c"))
    titles = spark.createDataFrame(list(TITLE_CONCEPTS.items()), "s string, c string")
    return names.select(F.col("p_name").alias("s"), F.col("p_name").alias("c")).unionAll(nouns).unionAll(adjectives).unionAll(titles).toDF("surface", "concept")


def edges(spark: SparkSession, sf_dir: str) -> DataFrame:
    """(child, parent, kind): part to name, type and brand; name to noun and adjective class; nouns upwards; faults."""
    part = load(spark, sf_dir, "part")
    key = F.concat(F.lit("part/"), F.col("p_partkey").cast("string"))
    named = part.select(key.alias("child"), F.col("p_name").alias("parent"), F.lit("instance").alias("kind"))
    kinds = part.select(key.alias("child"), F.concat(F.lit("type:"), "p_type").alias("parent"), F.lit("subclass").alias("kind"))
    brands = part.select(key.alias("child"), F.concat(F.lit("brand:"), "p_brand").alias("parent"), F.lit("subclass").alias("kind"))
    names = part.select("p_name").distinct()
    nouns = names.select(F.col("p_name").alias("child"), F.element_at(F.split("p_name", " "), 2).alias("parent"), F.lit("subclass").alias("kind"))
    adjectives = names.select(F.col("p_name").alias("child"), F.concat(F.lit("class:"), F.element_at(F.split("p_name", " "), 1)).alias("parent"), F.lit("subclass").alias("kind"))
    fixed = [(n, c) for n, c in NOUN_CLASS.items()] + [(c, UPPER_CHAIN[0]) for c in sorted(set(NOUN_CLASS.values()))] + list(zip(UPPER_CHAIN, UPPER_CHAIN[1:], strict=False)) + MISUSE_EDGES
    constants = spark.createDataFrame([(a, b, "subclass") for a, b in fixed], "child string, parent string, kind string")
    return named.unionAll(kinds).unionAll(brands).unionAll(nouns).unionAll(adjectives).unionAll(constants)


def tokens(text: Column) -> Column:
    return F.regexp_extract_all(F.lower(text), F.lit(r"\p{L}+(?:'\p{L}+)*"), F.lit(0))


def recognise(utterances: DataFrame, names: DataFrame, max_ngram: int = 3, keys: tuple[str, ...] = ("book", "doc_id", "ordinal")) -> DataFrame:
    """(…keys, start, len, surface, concept): leftmost-longest mentions that don't overlap.

    N-grams of all examples meet the dictionary in one equi-join (broadcast behind a count);
    the few that hit are put in order per example.
    """
    own = utterances.select(*keys, tokens(F.col("translation")).alias("t"))
    grams = own.select(*keys, "t", F.posexplode("t").alias("start", "w")).withColumn("len", F.explode(F.sequence(F.lit(1), F.least(F.lit(max_ngram), F.size("t") - F.col("start")))))
    grams = grams.select(*keys, "start", "len", F.array_join(F.slice("t", F.col("start") + 1, F.col("len")), " ").alias("surface"))
    side = names.dropDuplicates(["surface"])
    side = F.broadcast(side) if side.count() <= BROADCAST_ROWS else side
    hits = grams.join(side, "surface").groupBy(*keys).agg(F.array_sort(F.collect_list(F.struct("start", (-F.col("len")).alias("neg"), "surface", "concept"))).alias("h"))
    kept = F.aggregate("h", F.struct(F.lit(0).alias("end"), F.slice("h", 1, 0).alias("k")), lambda a, x: F.when(x["start"] >= a["end"], F.struct((x["start"] - x["neg"]).alias("end"), F.concat(a["k"], F.array(x)).alias("k"))).otherwise(a), lambda a: a["k"])
    return hits.select(*keys, F.explode(kept).alias("x")).select(*keys, "x.start", (-F.col("x.neg")).alias("len"), "x.surface", "x.concept")


def drop_mentions(links: DataFrame, surfaces=MENTION_BLACKLIST) -> DataFrame:
    """Without mentions that were found to be wrong."""
    return links.where(~F.col("surface").isin(list(surfaces)))


def superclass_closure(spark: SparkSession, graph: DataFrame, seeds: DataFrame, *, max_depth: int = 32, cut: list[str] | None = None) -> DataFrame:
    """(concept, ancestor, depth) with the least depth; the first step follows all edges, later ones subclass edges.

    Only what is reachable from ``seeds`` (concept) is climbed. A pair seen before is not
    climbed again, so cycles end. With ``cut`` the climb stops at these ancestors.
    """
    ws = Workspace(spark, "closure")
    graph = ws.keep(graph.select("child", "parent", "kind").distinct(), "edges")
    blocked = lambda df: df.where(~F.col("ancestor").isin(cut)) if cut else df
    level = seeds.select("concept").distinct().join(graph.select(F.col("child").alias("concept"), F.col("parent").alias("ancestor")), "concept").where("concept <> ancestor").distinct()
    seen = frontier = ws.keep(blocked(level).withColumn("depth", F.lit(1)), "level1")
    up = graph.where("kind = 'subclass'").select(F.col("child").alias("ancestor"), F.col("parent").alias("next"))
    for depth in range(2, max_depth + 1):
        level = frontier.select("concept", "ancestor").join(up, "ancestor").select("concept", F.col("next").alias("ancestor")).where("concept <> ancestor").distinct()
        frontier = ws.keep(blocked(level).join(seen, ["concept", "ancestor"], "left_anti").withColumn("depth", F.lit(depth)), f"level{depth}")
        if frontier.isEmpty():
            break
        seen = seen.unionAll(frontier)
    return seen


def is_blacklisted(ancestor: Column) -> Column:
    test = ancestor.isin(ANCESTOR_BLACKLIST)
    for p in ANCESTOR_BLACKLIST_PREFIXES:
        test = test | ancestor.startswith(p)
    return test


def prune_ancestors(closure: DataFrame) -> DataFrame:
    """Hides blacklisted ancestors; what lies above them stays."""
    return closure.where(~is_blacklisted(F.col("ancestor")))


def attach_parents(links: DataFrame, closure: DataFrame) -> DataFrame:
    """(book, doc_id, ordinal, concept, ancestor): each link's ancestors."""
    side = closure.select("concept", "ancestor")
    side = F.broadcast(side) if side.count() <= BROADCAST_ROWS else side
    return links.select("book", "doc_id", "ordinal", "concept").join(side, "concept")


def concept_counts(links: DataFrame, closure: DataFrame) -> DataFrame:
    """(inherited, concept, n): direct links counted by concept before their ancestors are looked up, so only counts are joined."""
    direct = links.groupBy("concept").agg(F.count(F.lit(1)).alias("n"))
    above = direct.join(closure.select("concept", "ancestor"), "concept").groupBy(F.col("ancestor").alias("concept")).agg(F.sum("n").alias("n"))
    return direct.select(F.lit(False).alias("inherited"), "concept", "n").unionAll(above.select(F.lit(True).alias("inherited"), "concept", "n"))


#: Prefixes of concepts that come from imported classifications: what a user knows of the graph's sources, not of its faults.
SCHEMES = {"economic": "type:", "regional": "brand:"}


def suspect_ancestors(graph: DataFrame, schemes: dict[str, str] = SCHEMES) -> DataFrame:
    """(concept, kind, evidence) of five kinds of trouble, by the graph's structure.

    * misuse: a superclass without superclasses that only one concept has, which has others
      too; and two concepts that are each other's superclass. Evidence: the superclass.
    * upper_chain: a concept whose only superclass has no other subclass, so the step up tells
      nothing.
    * conjunct: a name of two words whose second is a concept itself, and which recombines:
      both words stand in other such names too.
    * economic, regional: classes of an imported classification from which nothing outside it
      is reached.
    """
    up = graph.where("kind = 'subclass' AND child <> parent").select("child", "parent").distinct()
    plain = up
    for prefix in schemes.values():
        plain = plain.where(~F.startswith("parent", F.lit(prefix)))
    out = plain.groupBy("child").agg(F.count(F.lit(1)).alias("n_up"))
    into = plain.groupBy("parent").agg(F.count(F.lit(1)).alias("n_down"))
    mutual = plain.join(plain.toDF("parent", "child"), ["child", "parent"], "left_semi")
    dead = plain.join(out, "child").where("n_up > 1").join(into, "parent").where("n_down = 1").join(out.select(F.col("child").alias("parent")), "parent", "left_anti")
    misuse = dead.select("child", "parent").unionAll(mutual.select("child", "parent")).select(F.col("child").alias("concept"), F.lit("misuse").alias("kind"), F.col("parent").alias("evidence"))
    only = out.where("n_up = 1").select("child")
    upper = plain.join(only, "child").join(into.where("n_down = 1"), "parent").join(mutual.select("child").distinct(), "child", "left_anti").select(F.col("child").alias("concept"), F.lit("upper_chain").alias("kind"), F.col("parent").alias("evidence"))
    two = F.split("child", " ")
    named = plain.where(F.size(two) == 2).select("child", "parent", F.element_at(two, 1).alias("a"), F.element_at(two, 2).alias("b")).where("parent = b")
    first = named.groupBy("a").agg(F.count(F.lit(1)).alias("k")).where("k > 1").select("a")
    second = named.groupBy("b").agg(F.count(F.lit(1)).alias("k")).where("k > 1").select("b")
    conjunct = named.join(first, "a").join(second, "b").select(F.col("child").alias("concept"), F.lit("conjunct").alias("kind"), F.col("parent").alias("evidence"))
    found = misuse.unionAll(upper).unionAll(conjunct)
    for kind, prefix in schemes.items():
        inside = up.where(F.startswith("parent", F.lit(prefix))).select(F.col("parent").alias("concept")).distinct()
        leaves = up.where(F.startswith("child", F.lit(prefix)) & ~F.startswith("parent", F.lit(prefix))).select(F.col("child").alias("concept"))
        found = found.unionAll(inside.join(leaves, "concept", "left_anti").select("concept", F.lit(kind).alias("kind"), F.lit(prefix).alias("evidence")))
    return found


def concept_links(spark: SparkSession, utterances: DataFrame, names: DataFrame, graph: DataFrame, options: ConceptOptions = ConceptOptions()) -> DataFrame:
    """(book, doc_id, ordinal, concept, inherited) after both blacklists, as the options say."""
    links = recognise(utterances, names, options.max_ngram)
    links = drop_mentions(links) if options.mention_blacklist else links
    links = Workspace(spark, "links").keep(links, "links")
    direct = links.select("book", "doc_id", "ordinal", "concept", F.lit(False).alias("inherited"))
    if not options.hierarchy:
        return direct
    cut = options.prune == "cut" and options.ancestor_blacklist
    closure = superclass_closure(spark, graph, links.select("concept"), max_depth=options.max_depth, cut=ANCESTOR_BLACKLIST if cut else None)
    closure = prune_ancestors(closure) if options.ancestor_blacklist else closure
    above = attach_parents(links, closure).select("book", "doc_id", "ordinal", F.col("ancestor").alias("concept"), F.lit(True).alias("inherited"))
    return direct.unionAll(above)


def concept_stats(links: DataFrame) -> DataFrame:
    """(tokens, types) of links; concepts are counted before they are counted again."""
    per = links.groupBy("concept").agg(F.count(F.lit(1)).alias("n"))
    return per.agg(F.coalesce(F.sum("n"), F.lit(0)).alias("tokens"), F.count(F.lit(1)).alias("types"))


def top_concepts(links: DataFrame, k: int) -> DataFrame:
    return links.groupBy("concept").agg(F.count(F.lit(1)).alias("n")).orderBy(F.desc("n"), "concept").limit(k)


def feature_crosstab(utterances: DataFrame, links: DataFrame, roots: list[str], labels: list[str]) -> DataFrame:
    """(label, one column a root): examples whose gloss has the label, by concept above a participant."""
    from .glosses import extract_abbreviations

    under = links.where(F.col("concept").isin(roots)).select("doc_id", "ordinal", F.col("concept").alias("root")).distinct()
    marked = utterances.select("doc_id", "ordinal", F.explode(F.array_distinct(extract_abbreviations(F.col("gloss_line")))).alias("label")).where(F.col("label").isin(labels))
    return marked.join(under, ["doc_id", "ordinal"]).groupBy("label").pivot("root", roots).agg(F.count(F.lit(1))).fillna(0, roots)


def concept_density(utterances: DataFrame, links: DataFrame, books: DataFrame) -> DataFrame:
    """(kind, n_examples, n_links, density) of grammars and topical books."""
    kind = books.select("book", F.when(F.startswith("title", F.lit("A grammar of")), "grammar").otherwise("topical").alias("kind"))
    a = utterances.groupBy("book").agg(F.count(F.lit(1)).alias("n_examples"))
    b = links.groupBy("book").agg(F.count(F.lit(1)).alias("n_links"))
    both = a.join(b, "book", "left").join(kind, "book").groupBy("kind").agg(F.sum("n_examples").alias("n_examples"), F.coalesce(F.sum("n_links"), F.lit(0)).alias("n_links"))
    return both.withColumn("density", F.round(F.col("n_links") / F.col("n_examples"), 6))
