"""Queries for the operators and functions around the methods, and the streams."""

from __future__ import annotations

from pyspark.sql import functions as F

from ..operators import relational
from ..sources import corpus
from ..sources.io import load
from ..sources.workspace import BROADCAST_ROWS
from ..streaming import stream
from .base import LINES

QUERIES, ORACLES = {}, {}


def query(sql: str | None = None):
    def add(f):
        QUERIES[f.__name__] = f
        if sql:
            ORACLES[f.__name__] = sql
        return f

    return add


@query("""SELECT l_orderkey, l_linenumber, l_quantity, CASE WHEN l_discount >= 0.05 THEN 'high' ELSE 'low' END AS band FROM lineitem
WHERE l_quantity BETWEEN 10 AND 20 AND l_returnflag IN ('A', 'R') AND l_linestatus LIKE 'O%' AND l_shipdate IS NOT NULL""")
def op_project_filter(spark, d):
    li = load(spark, d, "lineitem")
    keep = F.col("l_quantity").between(10, 20) & F.col("l_returnflag").isin("A", "R") & F.col("l_linestatus").like("O%") & F.col("l_shipdate").isNotNull()
    return li.where(keep).select("l_orderkey", "l_linenumber", "l_quantity", F.when(F.col("l_discount") >= 0.05, "high").otherwise("low").alias("band"))


@query("""SELECT r_name AS family, p_name, count(*) AS n FROM lineitem JOIN part ON l_partkey = p_partkey JOIN orders ON l_orderkey = o_orderkey JOIN customer ON o_custkey = c_custkey
JOIN nation ON c_nationkey = n_nationkey JOIN region ON n_regionkey = r_regionkey GROUP BY r_name, p_name""")
def concept_demand_by_family(spark, d):
    """Which part concepts are asked for by which family: the star joined from its largest table, small sides left to the optimizer."""
    li = load(spark, d, "lineitem").select("l_partkey", "l_orderkey")
    part, orders, customer = load(spark, d, "part").select("p_partkey", "p_name"), load(spark, d, "orders").select("o_orderkey", "o_custkey"), load(spark, d, "customer").select("c_custkey", "c_nationkey")
    place = load(spark, d, "nation").join(F.broadcast(load(spark, d, "region")), F.col("n_regionkey") == F.col("r_regionkey")).select("n_nationkey", F.col("r_name").alias("family"))
    by = customer.join(F.broadcast(place), F.col("c_nationkey") == F.col("n_nationkey")).select("c_custkey", "family")
    who = orders.join(by, F.col("o_custkey") == F.col("c_custkey")).select("o_orderkey", "family")
    return li.join(part, F.col("l_partkey") == F.col("p_partkey")).join(who, F.col("l_orderkey") == F.col("o_orderkey")).groupBy("family", "p_name").agg(F.count(F.lit(1)).alias("n"))


def _join(hint):
    def run(spark, d):
        li, o = load(spark, d, "lineitem").select("l_orderkey", "l_quantity"), load(spark, d, "orders").select("o_orderkey", "o_orderpriority")
        asked = hint != "broadcast" or o.count() <= BROADCAST_ROWS  # more rows than the driver should hold are shuffled
        return li.join(o.hint(hint) if asked else o, F.col("l_orderkey") == F.col("o_orderkey")).groupBy("o_orderpriority").agg(F.count(F.lit(1)).alias("n"), F.sum("l_quantity").alias("quantity"))

    return run


for _name, _hint in (("op_join_sort_merge", "merge"), ("op_join_shuffle_hash", "shuffle_hash"), ("op_join_broadcast", "broadcast")):
    QUERIES[_name] = _join(_hint)
    ORACLES[_name] = "SELECT o_orderpriority, count(*) AS n, sum(l_quantity) AS quantity FROM lineitem JOIN orders ON l_orderkey = o_orderkey GROUP BY o_orderpriority"


@query("SELECT c_custkey, count(o_orderkey) AS n FROM customer LEFT JOIN orders ON c_custkey = o_custkey GROUP BY c_custkey")
def op_join_left(spark, d):
    o = load(spark, d, "orders").groupBy("o_custkey").agg(F.count(F.lit(1)).alias("n"))
    return load(spark, d, "customer").select("c_custkey").join(o, F.col("c_custkey") == F.col("o_custkey"), "left").select("c_custkey", F.coalesce("n", F.lit(0)).alias("n"))


@query("SELECT coalesce(s_nationkey, c_nationkey) AS nation, coalesce(s, 0) AS suppliers, coalesce(c, 0) AS customers FROM (SELECT s_nationkey, count(*) AS s FROM supplier GROUP BY 1) FULL JOIN (SELECT c_nationkey, count(*) AS c FROM customer WHERE c_acctbal > 5000 GROUP BY 1) ON s_nationkey = c_nationkey")
def op_join_full(spark, d):
    s = load(spark, d, "supplier").groupBy(F.col("s_nationkey").alias("nation")).agg(F.count(F.lit(1)).alias("suppliers"))
    c = load(spark, d, "customer").where("c_acctbal > 5000").groupBy(F.col("c_nationkey").alias("nation")).agg(F.count(F.lit(1)).alias("customers"))
    return s.join(c, "nation", "full").fillna(0, ["suppliers", "customers"])


@query("SELECT c_custkey FROM customer WHERE c_custkey IN (SELECT o_custkey FROM orders WHERE o_totalprice > 300000)")
def op_semi(spark, d):
    return load(spark, d, "customer").select("c_custkey").join(load(spark, d, "orders").where("o_totalprice > 300000").select(F.col("o_custkey").alias("c_custkey")), "c_custkey", "left_semi")


@query("SELECT c_custkey FROM customer WHERE c_custkey NOT IN (SELECT o_custkey FROM orders WHERE o_orderstatus = 'F')")
def op_anti(spark, d):
    return load(spark, d, "customer").select("c_custkey").join(load(spark, d, "orders").where("o_orderstatus = 'F'").select(F.col("o_custkey").alias("c_custkey")), "c_custkey", "left_anti")


@query("""SELECT c.event_id, p.event_id AS asof_value FROM (SELECT * FROM events WHERE event_type = 'click') c ASOF LEFT JOIN (SELECT * FROM events WHERE event_type = 'view') p ON c.user_id = p.user_id AND c.ts >= p.ts""")
def op_join_asof_note(spark, d):
    """For each click the user's latest view."""
    e = load(spark, d, "events").select("event_id", "user_id", "ts", "event_type")
    views = e.where("event_type = 'view'").select("user_id", "ts", F.col("event_id").alias("view_id"))
    return relational.asof_join(e.where("event_type = 'click'").select("event_id", "user_id", "ts"), views, "user_id", "ts", "view_id").select("event_id", "asof_value")


@query("""SELECT a.event_id AS view_id, b.event_id AS click_id FROM events a JOIN events b ON a.user_id = b.user_id AND a.event_type = 'view' AND b.event_type = 'click' AND b.ts >= a.ts AND b.ts <= a.ts + INTERVAL 1 HOUR""")
def op_join_interval(spark, d):
    e = load(spark, d, "events").select("event_id", "user_id", "ts", "event_type")
    views = e.where("event_type = 'view'").select(F.col("event_id").alias("view_id"), "user_id", F.col("ts").alias("view_ts"))
    clicks = e.where("event_type = 'click'").select(F.col("event_id").alias("click_id"), "user_id", F.col("ts").alias("click_ts"))
    return relational.interval_join(views, clicks, "user_id", "view_ts", "click_ts", 3600).select("view_id", "click_id")


@query("WITH b(band, lo, hi) AS (VALUES ('short', 2, 80), ('middle', 60, 200), ('long', 201, 100000))," + LINES + " SELECT band, count(*) AS n FROM p JOIN b ON length(line) BETWEEN lo AND hi GROUP BY band")
def op_join_length_band(spark, d):
    bands = spark.createDataFrame([("short", 2, 80), ("middle", 60, 200), ("long", 201, 100000)], "band string, lo int, hi int")
    rows = corpus.lines(spark, d).select(F.length("line").alias("n_chars"))
    return relational.band_join(rows, "n_chars", F.broadcast(bands), "lo", "hi", 1000).groupBy("band").agg(F.count(F.lit(1)).alias("n"))


@query("SELECT n_name, count(*) AS n FROM customer JOIN nation ON c_nationkey = n_nationkey GROUP BY n_name")
def op_join_skew(spark, d):
    c = load(spark, d, "customer").select(F.col("c_nationkey").alias("k"), "c_custkey")
    return relational.salted_join(c, load(spark, d, "nation").select(F.col("n_nationkey").alias("k"), "n_name"), "k", 4).groupBy("n_name").agg(F.count(F.lit(1)).alias("n"))


@query("SELECT count(DISTINCT l_partkey) AS parts, count(DISTINCT l_suppkey) AS suppliers, count(*) AS n FROM lineitem")
def op_count_distinct(spark, d):
    return load(spark, d, "lineitem").agg(F.count_distinct("l_partkey").alias("parts"), F.count_distinct("l_suppkey").alias("suppliers"), F.count(F.lit(1)).alias("n"))


@query()
def op_approx_distinct(spark, d):
    """Sketches beside the exact numbers: HLL for distinct parts, approximate median."""
    li = load(spark, d, "lineitem")
    return li.agg(F.count_distinct("l_partkey").alias("exact"), F.approx_count_distinct("l_partkey", 0.02).alias("approximate"), F.hll_sketch_estimate(F.hll_sketch_agg("l_partkey")).alias("hll"), F.median("l_quantity").alias("exact_median"), F.approx_percentile("l_quantity", 0.5).alias("approximate_median"))


@query("SELECT l_returnflag, l_linestatus, count(*) AS n, grouping_id(l_returnflag, l_linestatus) AS gid FROM lineitem GROUP BY CUBE (l_returnflag, l_linestatus)")
def op_cube_facets(spark, d):
    return load(spark, d, "lineitem").cube("l_returnflag", "l_linestatus").agg(F.count(F.lit(1)).alias("n"), F.grouping_id().alias("gid"))


@query("SELECT r_name, n_name, count(*) AS n FROM customer JOIN nation ON c_nationkey = n_nationkey JOIN region ON n_regionkey = r_regionkey GROUP BY ROLLUP (r_name, n_name)")
def op_rollup_family(spark, d):
    c = load(spark, d, "customer").groupBy("c_nationkey").agg(F.count(F.lit(1)).alias("k"))
    places = load(spark, d, "nation").join(load(spark, d, "region"), F.col("n_regionkey") == F.col("r_regionkey"))
    return c.join(F.broadcast(places), F.col("c_nationkey") == F.col("n_nationkey")).rollup("r_name", "n_name").agg(F.sum("k").alias("n"))


@query("SELECT o_orderpriority, count(*) FILTER (o_orderstatus = 'F') AS \"F\", count(*) FILTER (o_orderstatus = 'O') AS \"O\", count(*) FILTER (o_orderstatus = 'P') AS \"P\" FROM orders GROUP BY o_orderpriority")
def op_pivot(spark, d):
    return load(spark, d, "orders").groupBy("o_orderpriority").pivot("o_orderstatus", ["F", "O", "P"]).agg(F.count(F.lit(1))).fillna(0)


@query("SELECT measure, round(sum(v), 2) AS total FROM (SELECT 'discount' AS measure, l_discount AS v FROM lineitem UNION ALL SELECT 'tax', l_tax FROM lineitem) GROUP BY measure")
def op_unpivot(spark, d):
    li = load(spark, d, "lineitem").select("l_orderkey", F.col("l_discount").alias("discount"), F.col("l_tax").alias("tax"))
    return li.unpivot("l_orderkey", ["discount", "tax"], "measure", "v").groupBy("measure").agg(F.round(F.sum("v"), 2).alias("total"))


@query("SELECT c_nationkey, c_custkey, c_acctbal, CAST(rank() OVER (PARTITION BY c_nationkey ORDER BY c_acctbal DESC) AS INTEGER) AS rk FROM customer QUALIFY rk <= 3")
def op_rank_top3(spark, d):
    from pyspark.sql import Window

    w = Window.partitionBy("c_nationkey").orderBy(F.desc("c_acctbal"))
    return load(spark, d, "customer").select("c_nationkey", "c_custkey", "c_acctbal", F.rank().over(w).alias("rk")).where("rk <= 3")


@query("""SELECT o_custkey, o_orderkey, round(sum(o_totalprice) OVER (PARTITION BY o_custkey ORDER BY o_orderdate, o_orderkey ROWS UNBOUNDED PRECEDING), 2) AS running, lag(o_orderkey) OVER (PARTITION BY o_custkey ORDER BY o_orderdate, o_orderkey) AS before FROM orders""")
def op_running_share(spark, d):
    from pyspark.sql import Window

    w = Window.partitionBy("o_custkey").orderBy("o_orderdate", "o_orderkey")
    return load(spark, d, "orders").select("o_custkey", "o_orderkey", F.round(F.sum("o_totalprice").over(w.rowsBetween(Window.unboundedPreceding, 0)), 2).alias("running"), F.lag("o_orderkey").over(w).alias("before"))


@query("SELECT o_orderkey, o_totalprice FROM orders ORDER BY o_totalprice DESC, o_orderkey LIMIT 25 OFFSET 25")
def op_offset_page(spark, d):
    return load(spark, d, "orders").select("o_orderkey", "o_totalprice").orderBy(F.desc("o_totalprice"), "o_orderkey").limit(50).offset(25)


@query("(SELECT c_nationkey AS k FROM customer INTERSECT SELECT s_nationkey FROM supplier) EXCEPT SELECT n_nationkey FROM nation WHERE n_regionkey = 0")
def op_set_operations(spark, d):
    c, s = load(spark, d, "customer").select(F.col("c_nationkey").alias("k")), load(spark, d, "supplier").select(F.col("s_nationkey").alias("k"))
    return c.intersect(s).subtract(load(spark, d, "nation").where("n_regionkey = 0").select(F.col("n_nationkey").alias("k")))


@query("SELECT doc_id FROM documents WHERE CAST('0x' || substr(sha256('s' || doc_id), 1, 8) AS BIGINT) < 429496729")
def op_hash_sample(spark, d):
    return relational.hash_sample(load(spark, d, "documents").select("doc_id"), "doc_id", 429496729 / 2**32, "s")


@query("SELECT label, count(*) AS n, round(avg(list_cosine_similarity(embedding::DOUBLE[], (SELECT embedding::DOUBLE[] FROM embeddings WHERE vec_id = 0))), 6) AS mean_cosine FROM embeddings GROUP BY label")
def similar_examples(spark, d):
    """Mean cosine to one query vector by label."""
    e = load(spark, d, "embeddings")
    q = e.where("vec_id = 0").select(F.col("embedding").alias("q"), F.lit(1).alias("one")).limit(1)
    return e.withColumn("one", F.lit(1)).join(F.broadcast(q), "one").groupBy("label").agg(F.count(F.lit(1)).alias("n"), F.round(F.avg(relational.cosine(F.col("embedding"), F.col("q"))), 6).alias("mean_cosine"))


@query("""SELECT conv_id, turn, length(text) AS n, lower(substr(text, 1, 5)) AS head, reverse(substr(text, 1, 5)) AS back, lpad(role, 12, '.') AS padded, md5(text) AS h, levenshtein(role, 'user') AS dist, string_split(text, ' ')[1] AS first_word, strpos(text, ' ') AS blank, replace(role, 'user', 'human') AS renamed FROM conversations""")
def fn_strings(spark, d):
    t = F.col("text")
    return load(spark, d, "conversations").select("conv_id", "turn", F.length(t).cast("long").alias("n"), F.lower(F.substring(t, 1, 5)).alias("head"), F.reverse(F.substring(t, 1, 5)).alias("back"), F.lpad("role", 12, ".").alias("padded"), F.md5(t).alias("h"), F.levenshtein("role", F.lit("user")).cast("long").alias("dist"), F.element_at(F.split(t, " "), 1).alias("first_word"), F.instr(t, " ").cast("long").alias("blank"), F.replace("role", F.lit("user"), F.lit("human")).alias("renamed"))


@query("""SELECT o_orderkey, year(o_orderdate) AS y, month(o_orderdate) AS m, date_diff('day', DATE '1995-01-01', o_orderdate::DATE) AS days, o_orderdate::DATE + 30 AS due FROM orders""")
def fn_dates(spark, d):
    day = F.to_date("o_orderdate")
    return load(spark, d, "orders").select("o_orderkey", F.year("o_orderdate").cast("long").alias("y"), F.month("o_orderdate").cast("long").alias("m"), F.date_diff(day, F.lit("1995-01-01").cast("date")).cast("long").alias("days"), F.date_add(day, 30).alias("due"))


@query("""SELECT l_orderkey, l_linenumber, round(ln(l_extendedprice), 6) AS lg, round(sqrt(l_quantity), 6) AS sq, greatest(l_tax, l_discount) AS hi, CASE WHEN l_tax = 0 THEN NULL ELSE round(l_discount / l_tax, 6) END AS r, l_orderkey % 7 AS rest FROM lineitem""")
def fn_math(spark, d):
    return load(spark, d, "lineitem").select("l_orderkey", "l_linenumber", F.round(F.log("l_extendedprice"), 6).alias("lg"), F.round(F.sqrt("l_quantity"), 6).alias("sq"), F.greatest("l_tax", "l_discount").alias("hi"), F.round(F.try_divide("l_discount", "l_tax"), 6).alias("r"), F.pmod("l_orderkey", F.lit(7)).alias("rest"))


@query("""WITH w AS (SELECT doc_id, string_split(text, ' ') AS w FROM documents)
SELECT doc_id, len(w) AS n, len(list_distinct(w)) AS kinds, array_to_string(w[1:3], '¦') AS head, array_to_string(list_sort(w)[1:2], '¦') AS low, list_contains(w, 'the') AS has, list_sum(list_transform(w, lambda x: length(x)))::BIGINT AS chars, len(list_filter(w, lambda x: length(x) > 6)) AS longs FROM w""")
def fn_arrays(spark, d):
    w = F.split("text", " ")
    return load(spark, d, "documents").select("doc_id", F.explode(F.array(w)).alias("w")).select("doc_id", F.size("w").cast("long").alias("n"), F.size(F.array_distinct("w")).cast("long").alias("kinds"), F.array_join(F.slice("w", 1, 3), "¦").alias("head"), F.array_join(F.slice(F.array_sort("w"), 1, 2), "¦").alias("low"), F.array_contains("w", "the").alias("has"), F.aggregate("w", F.lit(0).cast("long"), lambda a, x: a + F.length(x)).alias("chars"), F.size(F.filter("w", lambda x: F.length(x) > 6)).cast("long").alias("longs"))


@query("""SELECT event_id, CAST(json_extract_string(props, '$.k') AS BIGINT) AS k, json_extract_string(props, '$.none') IS NULL AS none FROM events""")
def fn_json(spark, d):
    return load(spark, d, "events").select("event_id", F.from_json("props", "k BIGINT")["k"].alias("k"), F.get_json_object("props", "$.none").isNull().alias("none"))


@query("SELECT page_id, regexp_extract(url, '^([a-z]+)://', 1) AS scheme, regexp_extract(url, '://([^/?#]*)', 1) AS host, nullif(regexp_extract(url, '[?]([^#]*)', 1), '') AS query FROM pages")
def fn_urls(spark, d):
    u = F.col("url")
    return load(spark, d, "pages").select("page_id", F.parse_url(u, F.lit("PROTOCOL")).alias("scheme"), F.parse_url(u, F.lit("HOST")).alias("host"), F.parse_url(u, F.lit("QUERY")).alias("query"))


@query("""SELECT page_id, len(regexp_extract_all(html, '<p>')) AS n_paragraphs, len(regexp_extract_all(html, '<li>')) AS n_items, length(regexp_replace(html, '<[^>]*>', '', 'g')) AS n_text FROM pages""")
def page_text_blocks(spark, d):
    h = F.col("html")
    return load(spark, d, "pages").select("page_id", F.regexp_count(h, F.lit("<p>")).cast("long").alias("n_paragraphs"), F.regexp_count(h, F.lit("<li>")).cast("long").alias("n_items"), F.length(F.regexp_replace(h, "<[^>]*>", "")).cast("long").alias("n_text"))


# ---- streams: each run takes what is there and stops, and must equal the batch answer

def _events(spark, d):
    return stream.with_lateness(stream.read_stream(spark, f"{d}/event[s].parquet", stream.EVENTS))


def _run(df, name, mode="append"):
    return stream.run_available(df, name, _checkpoint(df.sparkSession, name), mode)


def _checkpoint(spark, name):
    from ..sources.workspace import shared_dir
    import uuid

    return f"{shared_dir(spark)}/stream-{name}-{uuid.uuid4().hex}"


@query("SELECT date_trunc('day', ts) AS start, event_type, count(*) AS n, round(sum(value), 2) AS total FROM events GROUP BY 1, 2")
def stream_windows(spark, d):
    out = _run(stream.stream_windows(_events(spark, d)), "igt_windows", "complete")
    return out.select(F.col("start").cast("timestamp_ntz").alias("start"), "event_type", "n", F.round("total", 2).alias("total"))


@query("""SELECT w AS start, event_type, count(*) AS n FROM (SELECT event_type, unnest([date_trunc('hour', ts), date_trunc('hour', ts) - INTERVAL 1 HOUR]) AS w FROM events) GROUP BY 1, 2""")
def stream_sliding(spark, d):
    out = _run(stream.stream_windows(_events(spark, d), "2 hours", "1 hour"), "igt_sliding", "complete")
    return out.select(F.col("start").cast("timestamp_ntz").alias("start"), "event_type", "n")


@query("""WITH g AS (SELECT user_id, ts, CASE WHEN ts < lag(ts) OVER (PARTITION BY user_id ORDER BY ts) + INTERVAL 30 MINUTE THEN 0 ELSE 1 END AS first FROM events),
s AS (SELECT user_id, ts, sum(first) OVER (PARTITION BY user_id ORDER BY ts ROWS UNBOUNDED PRECEDING) AS k FROM g)
SELECT user_id, min(ts) AS start, max(ts) + INTERVAL 30 MINUTE AS "end", count(*) AS n FROM s GROUP BY user_id, k""")
def stream_sessions(spark, d):
    out = _run(stream.stream_sessions(_events(spark, d)), "igt_sessions", "complete")
    return out.select("user_id", F.col("start").cast("timestamp_ntz").alias("start"), F.col("end").cast("timestamp_ntz").alias("end"), "n")


@query("SELECT DISTINCT user_id, event_type FROM events")
def stream_dedup(spark, d):
    """First arrivals of each pair; all of the file is within the watermark of a month."""
    e = stream.with_lateness(stream.read_stream(spark, f"{d}/event[s].parquet", stream.EVENTS), "40 days")
    return _run(stream.stream_dedup(e.select("user_id", "event_type", "ts"), ("user_id", "event_type")).select("user_id", "event_type"), "igt_dedup")


@query("""SELECT a.event_id AS view_id, b.event_id AS click_id, a.user_id FROM events a JOIN events b ON a.user_id = b.user_id AND a.event_type = 'view' AND b.event_type = 'click' AND b.ts >= a.ts AND b.ts <= a.ts + INTERVAL 1 HOUR""")
def stream_join(spark, d):
    return _run(stream.stream_join(_events(spark, d).where("event_type = 'view'"), _events(spark, d).where("event_type = 'click'"), "1 HOUR"), "igt_join")
