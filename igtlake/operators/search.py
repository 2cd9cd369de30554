"""Search: an inverted index with BM25, fields, facets, ranges, pages, a query language subset."""

from __future__ import annotations

import json
import re
import time
from dataclasses import dataclass, field

from pyspark.sql import Column, DataFrame, Window
from pyspark.sql import functions as F

from ..functions.tex import let
from ..sources.workspace import Workspace

K1, B = 1.2, 0.75


def analyse(text: Column) -> Column:
    """Lower-case runs of letters; no stop words, no stemming."""
    return F.regexp_extract_all(F.lower(text), F.lit(r"\p{L}+"), F.lit(0))


@dataclass
class Index:
    """postings (field, term, key, tf, len), terms (field, term, df), fields (field, n, avg_len); ``parts`` folders by term, if stored."""

    postings: DataFrame
    terms: DataFrame
    fields: DataFrame
    parts: int = 0


def terms_of(words: Column) -> Column:
    """array<struct<term, tf>> of a document's words, by term; empty without any."""

    def counted(t: Column) -> Column:
        starts = F.filter(F.sequence(F.lit(0), F.size(t) - 1), lambda i: (i == 0) | (F.get(t, i) != F.get(t, i - 1)))
        return let(starts, lambda at: F.transform(at, lambda s, j: F.struct(F.get(t, s).alias("term"), (F.coalesce(F.get(at, j + 1), F.size(t)) - s).cast("long").alias("tf"))))

    return let(F.sort_array(words), lambda t: F.when(F.size(t) > 0, counted(t)).otherwise(F.array().cast("array<struct<term: string, tf: bigint>>")))


def build_index(rows: DataFrame, key: str, fields: list[str]) -> Index:
    """Terms are counted inside each document's row: its words are sorted, and a term's count is how far the next one begins.

    So postings need no shuffle; keys are taken to be distinct.
    """
    texts = rows.select(F.col(key).alias("key"), F.explode(F.map_from_arrays(F.array(*[F.lit(f) for f in fields]), F.array(*[F.col(f).cast("string") for f in fields]))).alias("field", "text"))
    words = analyse(F.coalesce("text", F.lit("")))
    docs = texts.select("key", "field", F.explode(F.array(words)).alias("t")).withColumn("len", F.size("t")).where("len > 0")
    postings = docs.select("key", "field", "len", F.inline(terms_of(F.col("t")))).select("field", "term", "key", "len", "tf")
    per_field = texts.groupBy("field").agg(F.count(F.lit(1)).alias("n"), F.avg(F.size(words)).alias("avg_len"))
    return Index(postings, _document_counts(postings), per_field)


def _document_counts(postings: DataFrame) -> DataFrame:
    return postings.groupBy("field", "term").agg(F.count(F.lit(1)).alias("df"))


def _contribution() -> Column:
    idf = F.log(1 + (F.col("n") - F.col("df") + 0.5) / (F.col("df") + 0.5))
    return idf * F.col("tf") * (K1 + 1) / (F.col("tf") + K1 * (1 - B + B * F.col("len") / F.col("avg_len")))


def field_scores(index: Index, terms: list[str], fields: list[str] | None = None) -> DataFrame:
    """(key, field, score, matched): BM25 of each field; a query has few terms, so their statistics are broadcast."""
    stats = index.terms.where(F.col("term").isin(terms)).join(F.broadcast(index.fields), "field")
    stats = stats.where(F.col("field").isin(fields)) if fields else stats
    postings = index.postings.where(F.col("term").isin(terms))
    if index.parts:  # only these terms' folders are read
        folders = index.postings.sparkSession.range(1).select(F.explode(F.array(*[F.pmod(F.xxhash64(F.lit(t)), F.lit(index.parts)).cast("int") for t in terms] or [F.lit(0)])).alias("p")).distinct().collect()
        postings = postings.where(F.col("part").isin([r["p"] for r in folders]))
    hits = postings.join(F.broadcast(stats), ["field", "term"])
    return hits.groupBy("key", "field").agg(F.sum(_contribution()).alias("score"), F.count(F.lit(1)).alias("matched"))


def multi_match(index: Index, query: list[str], fields: list[str] | None = None, kind: str = "best_fields") -> DataFrame:
    """(key, score): the best field's score, or with ``most_fields`` the sum."""
    per = field_scores(index, query, fields)
    how = F.max("score") if kind == "best_fields" else F.sum("score")
    return per.groupBy("key").agg(how.alias("score"))


def field_match(index: Index, name: str, query: list[str], operator: str = "or") -> DataFrame:
    """(key, score) of one field; with ``and`` all terms must occur."""
    per = field_scores(index, query, [name])
    return (per.where(F.col("matched") == len(set(query))) if operator == "and" else per).select("key", "score")


def scan_search(rows: DataFrame, key: str, name: str, terms: list[str]) -> DataFrame:
    """Rows that hold a term, by reading all: the exact check of the index."""
    return rows.where(F.arrays_overlap(analyse(F.col(name)), F.array(*[F.lit(t) for t in terms]))).select(F.col(key).alias("key"))


def range_filter(c: Column, low, high) -> Column:
    return c.between(low, high)


def facets(hits: DataFrame, names: list[str], size: int = 3) -> DataFrame:
    """(facet, value, n, rank) of all facets in one pass; ties by value. Array columns count each value once a hit."""
    kinds = dict(hits.dtypes)

    def values(n: str) -> Column:
        own = F.array_distinct(F.col(n)) if kinds[n].startswith("array") else F.array(F.col(n).cast("string"))
        return F.transform(own, lambda v: F.struct(F.lit(n).alias("facet"), v.cast("string").alias("value")))

    parts = [values(n) for n in names]
    counted = hits.select(F.inline(F.concat(*[F.coalesce(p, F.slice(p, 1, 0)) for p in parts]))).where(F.col("value").isNotNull()).groupBy("facet", "value").agg(F.count(F.lit(1)).alias("n"))
    w = Window.partitionBy("facet").orderBy(F.desc("n"), "value")
    return counted.withColumn("rank", F.row_number().over(w)).where(F.col("rank") <= size)


def concept_filter(rows: DataFrame, links: DataFrame, concept: str, *, include_children: bool = True) -> DataFrame:
    """Rows (doc_id, ordinal) linked to a concept, itself or through what lies below it."""
    wanted = links.where(F.col("concept") == concept)
    wanted = wanted if include_children else wanted.where(~F.col("inherited"))
    return rows.join(wanted.select("doc_id", "ordinal").distinct(), ["doc_id", "ordinal"], "left_semi")


def is_visible(embargo: Column, principal: str) -> Column:
    """Whether there is no embargo, or one that names the principal."""
    return embargo.isNull() | (embargo == principal)


def visible(rows: DataFrame, principal: str, embargo: str = "embargo") -> DataFrame:
    """Rows without an embargo, or whose embargo names the principal."""
    return rows.where(is_visible(F.col(embargo), principal)) if embargo in rows.columns else rows


def highlight(c: Column, terms: list[str], before: str = "<em>", after: str = "</em>") -> Column:
    """Marks whole words that are among the terms, in any case; terms are taken literally, and without any the text stays."""
    words = "|".join(re.escape(t) for t in sorted(set(terms), key=lambda t: (-len(t), t)) if t.strip())
    if not words:
        return c
    literal = lambda x: x.replace("\\", "\\\\").replace("$", "\\$")
    return F.regexp_replace(c, rf"(?iu)(?<![\p{{L}}\p{{N}}])({words})(?![\p{{L}}\p{{N}}])", f"{literal(before)}$1{literal(after)}")


@dataclass
class SearchRequest:
    query: list[str] = field(default_factory=list)
    fields: list[str] | None = None
    type: str = "best_fields"
    ranges: dict[str, tuple[int, int]] = field(default_factory=dict)
    terms: dict[str, str] = field(default_factory=dict)
    sort: str = "_score"
    start: int = 0
    size: int = 10
    excluded: list[SearchRequest] = field(default_factory=list)
    optional: list[SearchRequest] = field(default_factory=list)


@dataclass
class SearchResult:
    total: int
    rows: list
    elapsed_ms: float


def parse_query(body: str) -> SearchRequest:
    """The subset of the query language: multi_match, match, term, range, bool (must, filter, must_not, should), sort, from, size.

    What isn't known raises: a clause that is passed over would give other hits than were asked for.
    """
    doc = json.loads(body)
    if odd := set(doc) - {"query", "from", "size", "sort"}:
        raise ValueError(f"unknown: {sorted(odd)}")
    request = SearchRequest(size=int(doc.get("size", 10)), start=int(doc.get("from", 0)))
    if request.size < 0 or request.start < 0:
        raise ValueError("from and size must not be negative")
    if sort := doc.get("sort"):
        request.sort = sort if isinstance(sort, str) else next(iter(sort[0])) if isinstance(sort[0], dict) else sort[0]
    if "query" in doc:
        _read(doc["query"], request)
    return request


def _read(clause: dict, request: SearchRequest) -> None:
    (kind, value), = clause.items()
    if kind in ("multi_match", "match") and request.query:
        raise ValueError("more than one full-text clause in a bool")
    if kind == "multi_match":
        request.query, request.fields, request.type = value["query"].lower().split(), value.get("fields"), value.get("type", "best_fields")
    elif kind == "match":
        (name, text), = value.items()
        request.query, request.fields = str(text).lower().split(), [name]
    elif kind == "term":
        request.terms |= value
    elif kind == "range":
        for k, v in value.items():
            if odd := set(v) - {"gte", "lte"}:
                raise ValueError(f"unknown bound: {sorted(odd)}")
            request.ranges[k] = (v.get("gte", -(2**31)), v.get("lte", 2**31 - 1))
    elif kind == "bool":
        if odd := set(value) - {"must", "filter", "must_not", "should"}:
            raise ValueError(f"unknown in bool: {sorted(odd)}")
        listed = lambda k: value[k] if isinstance(value.get(k, []), list) else [value[k]]
        for part in (listed("must") if "must" in value else []) + (listed("filter") if "filter" in value else []):
            _read(part, request)
        for name, into in (("must_not", request.excluded), ("should", request.optional)):
            for part in listed(name) if name in value else []:
                one = SearchRequest()
                _read(part, one)
                into.append(one)
    elif kind == "match_all":
        pass
    else:
        raise ValueError(f"unknown clause: {kind}")


def _filtered(hits: DataFrame, request: SearchRequest) -> DataFrame:
    kinds = dict(hits.dtypes)
    for c, (low, high) in request.ranges.items():
        hits = hits.where(range_filter(F.col(c), low, high))
    for c, value in request.terms.items():
        hits = hits.where(F.array_contains(c, value) if kinds[c].startswith("array") else F.col(c) == value)
    return hits


def search(index: Index, rows: DataFrame, key: str, request: SearchRequest) -> DataFrame:
    """All hits with their score, after filters; without a query all rows score 0.

    Excluded clauses take their hits away. Optional ones add their scores; without any other
    clause at least one of them must hold.
    """
    hits = rows.join(multi_match(index, request.query, request.fields, request.type), rows[key] == F.col("key")).drop("key") if request.query else rows.withColumn("score", F.lit(0.0))
    hits = _filtered(hits, request)
    for one in request.excluded:
        hits = hits.join(search(index, rows, key, one).select(key), key, "left_anti")
    if request.optional:
        found = None
        for one in request.optional:
            part = search(index, rows, key, one).select(key, F.when(F.lit(bool(one.query)), F.col("score")).otherwise(F.lit(1.0)).alias("more"))
            found = part if found is None else found.unionAll(part)
        more = found.groupBy(key).agg(F.sum("more").alias("more"))
        needed = not (request.query or request.ranges or request.terms)
        hits = hits.join(more, key, "inner" if needed else "left").withColumn("score", F.col("score") + F.coalesce("more", F.lit(0.0))).drop("more")
    return hits


def page(hits: DataFrame, request: SearchRequest, key: str) -> DataFrame:
    """Hits ``start`` and following, by a bounded heap in each task instead of a sort of all hits."""
    order = [F.desc("score"), F.col(key)] if request.sort == "_score" else [F.col(request.sort), F.col(key)]
    top = hits.orderBy(*order).limit(request.start + request.size)
    return top.offset(request.start) if request.start else top


def run_search(index: Index, rows: DataFrame, key: str, request: SearchRequest) -> SearchResult:
    """Total, page and latency from one pass over the hits: each page row carries the total; a page's rows reach the driver."""
    began = time.perf_counter()
    hits = search(index, rows, key, request)
    if "total" in hits.columns:
        raise ValueError("a column named total is in the way")
    hits = Workspace(rows.sparkSession, "hits").keep(hits, "hits")  # a search is run once, then counted and paged
    found = page(hits, request, key).collect()
    return SearchResult(hits.count(), found, 1000 * (time.perf_counter() - began))


def write_index(index: Index, ws: Workspace, name: str = "index", parts: int = 64) -> Index:
    """The index as tables: postings in folders by a hash of the term, sorted by it, so that a query reads its terms' row groups."""
    part = F.pmod(F.xxhash64("term"), F.lit(parts)).cast("int")
    path = f"{ws.root}/{name}-postings"
    dealt = index.postings.withColumn("part", part)
    dealt.repartition(F.col("part"), F.pmod(F.xxhash64("key"), F.lit(8))).sortWithinPartitions("part", "field", "term").write.mode("overwrite").partitionBy("part").parquet(path)
    postings = ws.spark.read.schema(dealt.schema).parquet(path)
    return Index(postings, ws.keep(_document_counts(postings), f"{name}-terms"), ws.keep(index.fields, f"{name}-fields"), parts)


def open_index(spark, path: str, schemas: dict, parts: int = 64) -> Index:
    """An index that ``write_index`` left under ``path``."""
    read = lambda k: spark.read.schema(schemas[k]).parquet(f"{path}-{k}")
    return Index(read("postings"), read("terms"), read("fields"), parts)
