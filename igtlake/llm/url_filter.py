"""URL filter: listed (host, path) rules, a blocked Bloom filter, an exact hash join.

A rule is a host and a path prefix. It fits a URL whose host is the rule's or a subdomain
of it and whose path starts with the rule's. Each URL has few possible keys: every suffix of
its host at a dot, with every prefix of its path whose length occurs among the rules. A
blocked Bloom filter (one 64-bit block and ``PROBES`` bits in it for each key) drops nearly
all keys that are not listed; an exact equi-join on the full key removes the false positives
that pass. Of the rules that fit, the one with the longest host, then path, wins.

All of it is DataFrame functions. The filter has a block for every four rules, so that few
keys pass by chance however many rules there are; it and the rule table are broadcast behind
a check of their sizes, else the joins shuffle. Equal (host, path) pairs are judged once, so
a site with a third of the URLs costs no more than another; each row then takes its pair's
verdict. Rows without a host fit no rule; they are dealt over the tasks of that join.

Defined cases: null URLs and those without ``://`` have empty host and path and get the
default; repeated rows keep one output row each; empty tables give empty results; further
columns of the pages are ignored.
"""

from __future__ import annotations

from pyspark.sql import Column, DataFrame, SparkSession
from pyspark.sql import functions as F

from .common import narrow

PROBES, PER_BLOCK, LEAST_BLOCKS = 4, 4, 1 << 10
#: Keys that rows without a host are dealt to.
SPREAD = 64
_UPPER, _LOWER = "ABCDEFGHIJKLMNOPQRSTUVWXYZ", "abcdefghijklmnopqrstuvwxyz"


def host_of(url: Column) -> Column:
    """After the first ``://`` up to ``/``, ``?``, ``#`` or the end, with A-Z lower-cased; else empty."""
    return F.coalesce(F.translate(F.regexp_extract(url, r"(?s)^.*?://([^/?#]*)", 1), _UPPER, _LOWER), F.lit(""))


def path_of(url: Column) -> Column:
    """What follows the host, up to ``?``, ``#`` or the end; else empty."""
    return F.coalesce(F.regexp_extract(url, r"(?s)^.*?://[^/?#]*([^?#]*)", 1), F.lit(""))


def block_count(rules: int) -> int:
    """A power of two: about ``PER_BLOCK`` rules a block of 64 bits."""
    return max(LEAST_BLOCKS, 1 << (-(-rules // PER_BLOCK) - 1).bit_length())


def _block(key: Column, blocks: int) -> Column:
    return F.pmod(F.xxhash64(key), F.lit(blocks))


def _bits(key: Column) -> Column:
    """The key's bits within its block, from another hash."""
    at = lambda i: F.shiftright(F.hash(key, F.lit(i)), 3).bitwiseAND(F.lit(63)).cast("int")
    bits = F.lit(0).cast("long")
    for i in range(PROBES):
        bits = bits.bitwiseOR(F.call_function("shiftleft", F.lit(1).cast("long"), at(i)))
    return bits


def bloom(rules: DataFrame, blocks: int) -> DataFrame:
    """(block, filter): at most ``blocks`` rows."""
    return rules.select(_block(F.col("rule"), blocks).alias("block"), _bits(F.col("rule")).alias("bits")).groupBy("block").agg(F.bit_or("bits").alias("filter"))


def url_filter(spark: SparkSession, pages: DataFrame, rules: DataFrame, *, default: str = "allow") -> DataFrame:
    """(page_id, url, host, path, rule, verdict) for each row of ``pages`` (page_id, url).

    ``rules`` (host, path, verdict) must hold a (host, path) once; its string is host + path.
    """
    rules = rules.select(F.concat(F.translate("host", _UPPER, _LOWER), "path").alias("rule"), F.translate("host", _UPPER, _LOWER).alias("rule_host"), F.col("path").alias("rule_path"), F.col("verdict").alias("rule_verdict"))
    lengths = [r[0] for r in rules.select(F.length("rule_path")).distinct().collect()]  # one row for each length of a listed path
    judged = pages.select("page_id", "url", host_of(F.col("url")).alias("host"), path_of(F.col("url")).alias("path"))
    blocks = block_count(rules.count())
    distinct = judged.where("host <> ''").select("host", "path").distinct()

    labels = F.split("host", r"\.")
    keys = (
        distinct.withColumn("from", F.explode(F.sequence(F.lit(1), F.size(labels)))).withColumn("rule_host", F.array_join(F.slice(labels, F.col("from"), F.size(labels)), "."))
        .withColumn("n", F.explode(F.array(*[F.lit(n) for n in lengths]).cast("array<int>"))).where(F.length("path") >= F.col("n"))
        .select("host", "path", "rule_host", F.expr("substring(path, 1, n)").alias("rule_path"))
        .withColumn("rule", F.concat("rule_host", "rule_path"))
    )
    possible = keys.withColumn("block", _block(F.col("rule"), blocks)).withColumn("bits", _bits(F.col("rule"))).join(narrow(spark, bloom(rules, blocks)), "block").where(F.col("filter").bitwiseAND(F.col("bits")) == F.col("bits"))
    hits = possible.join(narrow(spark, rules), ["rule", "rule_host", "rule_path"])
    best = hits.groupBy("host", "path").agg(F.max(F.struct(F.length("rule_host").alias("h"), F.length("rule_path").alias("p"), "rule", "rule_verdict")).alias("best"))
    judged = judged.withColumn("salt", F.when(F.col("host") == "", F.pmod(F.xxhash64("page_id", "url"), F.lit(SPREAD))).otherwise(F.lit(0)))
    return judged.join(best.withColumn("salt", F.lit(0).cast("long")), ["host", "path", "salt"], "left").select("page_id", "url", "host", "path", F.col("best.rule").alias("rule"), F.coalesce("best.rule_verdict", F.lit(default)).alias("verdict"))
