"""Language linking: catalogue names, book titles, partial names with a uniqueness test.

Names are made distinct before they are looked up, so the cost follows the number of names,
not of examples. A partial name is found through n-grams of catalogue names: every name that
contains it holds its first trigram, so an equi-join proposes and ``contains`` decides.
"""

from __future__ import annotations

from dataclasses import dataclass

from pyspark.sql import Column, DataFrame, SparkSession, Window
from pyspark.sql import functions as F

from ..constants import GLOSS_TAG
from ..sources.io import load
from ..sources.workspace import BROADCAST_ROWS, Workspace

TITLE = r"^A grammar of (.+)$"


@dataclass(frozen=True)
class LinkOptions:
    exact: bool = True
    title: bool = True
    partial: bool = True
    one_language: bool = True
    title_overrides: bool = False


def catalogue(spark: SparkSession, sf_dir: str) -> DataFrame:
    """(code, name, level, parent_code): families, languages, dialects."""
    pad = lambda c: F.lpad(c.cast("string"), 4, "0")
    region, nation, customer = (load(spark, sf_dir, t) for t in ("region", "nation", "customer"))
    families = region.select(F.concat(F.lit("fami"), pad(F.col("r_regionkey"))).alias("code"), F.col("r_name").alias("name"), F.lit("family").alias("level"), F.lit(None).cast("string").alias("parent_code"))
    languages = nation.select(F.concat(F.lit("lang"), pad(F.col("n_nationkey"))).alias("code"), F.col("n_name").alias("name"), F.lit("language").alias("level"), F.concat(F.lit("fami"), pad(F.col("n_regionkey"))).alias("parent_code"))
    pairs = customer.select("c_nationkey", "c_mktsegment").distinct().join(F.broadcast(nation), F.col("c_nationkey") == F.col("n_nationkey"))
    dialects = pairs.select(F.concat(F.lit("dia"), F.lower(F.substring("c_mktsegment", 1, 1)), pad(F.col("c_nationkey"))).alias("code"), F.concat("n_name", F.lit("/"), "c_mktsegment").alias("name"), F.lit("dialect").alias("level"), F.concat(F.lit("lang"), pad(F.col("c_nationkey"))).alias("parent_code"))
    return families.unionAll(languages).unionAll(dialects)


def fold(name: Column) -> Column:
    """Lower case, without accents, single blanks."""
    return F.trim(F.regexp_replace(F.translate(F.lower(name), "áàâäãåéèêëíìîïóòôöõúùûüçñ", "aaaaaaeeeeiiiiooooouuuucn"), r"\s+", " "))


def link_exact(names: DataFrame, languoids: DataFrame) -> DataFrame:
    """(name, code, level) of names that one catalogue entry bears; two entries of one name link nothing."""
    entries = languoids.groupBy(fold(F.col("name")).alias("folded")).agg(F.count(F.lit(1)).alias("n"), F.min(F.struct("code", "level")).alias("e")).where("n = 1")
    return names.withColumn("folded", fold(F.col("name"))).join(entries, "folded").select("name", "e.code", "e.level")


def link_by_title(books: DataFrame, languoids: DataFrame) -> DataFrame:
    """(book, code, level): a grammar of X gives every example of the book the language X."""
    titled = books.select("book", F.nullif(F.regexp_extract("title", TITLE, 1), F.lit("")).alias("name")).where(F.col("name").isNotNull())
    return titled.join(link_exact(titled.select("name").distinct(), languoids), "name").select("book", "code", "level")


def partial_hits(names: DataFrame, languoids: DataFrame, *, prefix: bool = False) -> DataFrame:
    """(name, code, level) of all entries whose name contains (or begins with) the name."""
    entries = languoids.select("code", "level", fold(F.col("name")).alias("entry"))
    size, at = F.explode(F.sequence(F.lit(1), F.least(F.lit(3), F.length("entry")))), F.explode(F.sequence(F.lit(1), F.length("entry") - F.col("n") + 1))
    grams = entries.withColumn("n", size).withColumn("at", at).select("code", "level", "entry", F.substr("entry", F.col("at"), F.col("n")).alias("gram")).distinct()
    wanted = names.withColumn("folded", fold(F.col("name"))).where(F.length("folded") > 0).withColumn("gram", F.substring("folded", 1, 3))
    test = F.startswith("entry", "folded") if prefix else F.contains("entry", "folded")
    return wanted.join(grams, "gram").where(test).select("name", "code", "level")


def link_partial(names: DataFrame, languoids: DataFrame, *, one_language: bool = True, prefix: bool = False) -> DataFrame:
    """(name, code, level, method): the only hit, or else the only hit of level language."""
    is_lang = F.col("level") == "language"
    found = partial_hits(names, languoids, prefix=prefix).groupBy("name").agg(F.count(F.lit(1)).alias("n"), F.count_if(is_lang).alias("n_lang"), F.min(F.struct("code", "level")).alias("any"), F.min(F.when(is_lang, F.struct("code", "level"))).alias("lang"))
    single = F.col("n") == 1
    accept = single | (F.col("n_lang") == 1) if one_language else single
    pick = F.when(single, F.col("any")).otherwise(F.col("lang"))
    return found.where(accept).select("name", pick["code"].alias("code"), pick["level"].alias("level"), F.when(single, "partial_single").otherwise("partial_one_language").alias("method"))


def resolve_names(utterances: DataFrame, books: DataFrame, languoids: DataFrame, options: LinkOptions = LinkOptions()) -> tuple[DataFrame, DataFrame]:
    """(lang_name_raw, x) of each distinct name and (book, t) of each titled book, both struct<code, level, method>."""
    names = utterances.select(F.col("lang_name_raw").alias("name")).where(F.col("name").isNotNull()).distinct()
    spark = utterances.sparkSession
    empty = lambda schema: spark.createDataFrame([], schema)
    exact = link_exact(names, languoids) if options.exact else empty("name string, code string, level string")
    rest = names.join(exact, "name", "left_anti")
    partial = link_partial(rest, languoids, one_language=options.one_language) if options.partial else empty("name string, code string, level string, method string")
    by_name = exact.withColumn("method", F.lit("exact")).unionByName(partial)
    by_book = (link_by_title(books, languoids) if options.title else empty("book string, code string, level string")).select("book", F.struct("code", "level", F.lit("title").alias("method")).alias("t"))
    return by_name.select(F.col("name").alias("lang_name_raw"), F.struct("code", "level", "method").alias("x")), by_book


def attach_languages(utterances: DataFrame, named: DataFrame, by_book: DataFrame, *, title_overrides: bool = False) -> DataFrame:
    """Adds ``lang`` from the two written tables of ``resolve_names``."""
    if named.count() <= BROADCAST_ROWS:  # one row for each distinct name
        df = utterances.join(F.broadcast(named), "lang_name_raw", "left")
    else:  # rows without a name would all have one key
        df = utterances.where(F.col("lang_name_raw").isNotNull()).join(named, "lang_name_raw", "left").unionByName(utterances.where(F.col("lang_name_raw").isNull()), allowMissingColumns=True)
    df = df.join(F.broadcast(by_book) if by_book.count() <= BROADCAST_ROWS else by_book, "book", "left")
    first, second, third = F.when(F.col("x.method") == "exact", F.col("x")), F.col("t"), F.col("x")
    order = (second, first, third) if title_overrides else (first, second, third)
    none = F.struct(F.lit(None).cast("string").alias("code"), F.lit(None).cast("string").alias("level"), F.lit("none").alias("method"))
    return df.withColumn("lang", F.coalesce(*order, none)).drop("x", "t")


def link_languages(utterances: DataFrame, books: DataFrame, languoids: DataFrame, options: LinkOptions = LinkOptions()) -> DataFrame:
    """Adds ``lang`` struct<code, level, method>; method none where nothing fits."""
    named, by_book = resolve_names(utterances, books, languoids, options)
    ws = Workspace(utterances.sparkSession, "names")
    return attach_languages(utterances, ws.keep(named, "named"), ws.keep(by_book, "books"), title_overrides=options.title_overrides)


def link_context(utterances: DataFrame) -> DataFrame:
    """Adds ``context_name``: the example's own note, or the nearest one before it in its file."""
    w = Window.partitionBy("doc_id").orderBy("ordinal").rowsBetween(Window.unboundedPreceding, Window.currentRow)
    return utterances.withColumn("context_name", F.last("lang_name_raw", ignorenulls=True).over(w))


def language_coverage(linked: DataFrame) -> DataFrame:
    """(code, level, n_examples) of linked examples."""
    return linked.where(F.col("lang.code").isNotNull()).groupBy(F.col("lang.code").alias("code"), F.col("lang.level").alias("level")).agg(F.count(F.lit(1)).alias("n_examples"))


def languoid_closure(languoids: DataFrame, depth: int = 3) -> DataFrame:
    """(code, ancestor, depth) up the tree; the catalogue's depth is small and fixed."""
    up = languoids.where(F.col("parent_code").isNotNull()).select("code", F.col("parent_code").alias("ancestor"))
    level = up.withColumn("depth", F.lit(1))
    out = level
    for d in range(2, depth + 1):
        level = level.select("code", F.col("ancestor").alias("mid")).join(up.select(F.col("code").alias("mid"), "ancestor"), "mid").select("code", "ancestor", F.lit(d).alias("depth"))
        out = out.unionAll(level)
    return out


def examples_by_family(coverage: DataFrame, languoids: DataFrame) -> DataFrame:
    """(family, language, n_examples) with totals of families (language null) and of all (both null)."""
    closure = languoid_closure(languoids)
    names = languoids.select("code", "name", F.col("level").alias("l"))
    own = coverage.select("code", "n_examples").join(names, "code").select("code", F.col("code").alias("node"), "name", "l", "n_examples")
    above = coverage.select("code", "n_examples").join(closure, "code").join(names.select(F.col("code").alias("ancestor"), "name", "l"), "ancestor").select("code", F.col("ancestor").alias("node"), "name", "l", "n_examples")
    per = own.unionAll(above).groupBy("code", "n_examples").agg(F.max(F.when(F.col("l") == "family", F.col("name"))).alias("family"), F.max(F.when(F.col("l") == "language", F.col("name"))).alias("language"))
    return per.rollup("family", "language").agg(F.sum("n_examples").alias("n_examples"))


def vernacular_tag(iso3: Column, code: Column) -> Column:
    """The three-letter code; else the catalogue's code as a private subtag; else undetermined."""
    return F.coalesce(iso3, F.concat(F.lit("und-x-"), code), F.lit("und"))


def gloss_tag() -> Column:
    return F.lit(GLOSS_TAG)


def is_languoid_code(code: Column) -> Column:
    """Four letters or digits, then four digits."""
    return code.rlike("^[a-z0-9]{4}[0-9]{4}$")
