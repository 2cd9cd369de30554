"""Functions for what native expressions can't say, and names for SQL."""

from __future__ import annotations

from collections.abc import Iterator

import pandas as pd
from pyspark.sql import DataFrame, SparkSession
from pyspark.sql import functions as F


def strip_nested(texts: pd.Series) -> pd.Series:
    """Commands and braces of any depth dropped and their text kept, as a function for SQL; extraction has rules of its own."""

    def plain(text: str | None) -> str | None:
        if text is None:
            return None
        out, i, depth = [], 0, 0
        while i < len(text):
            c = text[i]
            if c == "\\" and i + 1 < len(text) and text[i + 1].isalpha():
                i += 1
                while i < len(text) and text[i].isalpha():
                    i += 1
                continue
            depth += (c == "{") - (c == "}")
            if c not in "{}":
                out.append(c)
            i += 1
        return " ".join("".join(out).split())

    return texts.map(plain)


def register(spark: SparkSession) -> None:
    """igt_mint, igt_tokens and igt_strip for SQL; the first two are native expressions."""
    spark.sql("CREATE OR REPLACE TEMPORARY FUNCTION igt_mint(line STRING) RETURNS STRING RETURN substring(sha2(line, 256), 1, 10)")
    spark.sql("CREATE OR REPLACE TEMPORARY FUNCTION igt_tokens(line STRING) RETURNS ARRAY<STRING> RETURN CASE WHEN trim(line) = '' THEN array() ELSE split(trim(line), '\\\\s+') END")
    spark.udf.register("igt_strip", F.pandas_udf(strip_nested, "string"))


def automaton_mentions(utterances: DataFrame, surfaces: list[str]) -> DataFrame:
    """(doc_id, ordinal, surface) by one Aho-Corasick pass a row: for dictionaries of many names.

    The automaton is broadcast: the caller states the dictionary, whose size is its own.
    """
    import ahocorasick

    a = ahocorasick.Automaton()
    for s in surfaces:
        a.add_word(f" {s} ", s)
    a.make_automaton()
    shared = utterances.sparkSession.sparkContext.broadcast(a)

    def run(frames: Iterator[pd.DataFrame]) -> Iterator[pd.DataFrame]:
        for f in frames:
            rows = [(d, o, s) for d, o, t in zip(f["doc_id"], f["ordinal"], f["t"], strict=True) for s in sorted({s for _, s in shared.value.iter_long(f" {t} ")})]
            yield pd.DataFrame(rows, columns=["doc_id", "ordinal", "surface"])

    from ..operators.concepts import tokens

    return utterances.select("doc_id", "ordinal", F.array_join(tokens(F.col("translation")), "  ").alias("t")).select("doc_id", "ordinal", F.regexp_replace("t", "  ", " ").alias("t")).mapInPandas(run, "doc_id long, ordinal int, surface string")


def bootstrap_recall(flags: pd.Series) -> pd.Series:
    """Half the width of a 95 per cent bootstrap interval of the share of true flags: an aggregate over one group.

    Meant for review samples, which are bounded by their own size.
    """
    import numpy as np

    v = flags.to_numpy(dtype=float)
    draws = np.random.default_rng(0).choice(v, (400, len(v))).mean(axis=1) if len(v) else np.zeros(1)
    return float((np.quantile(draws, 0.975) - np.quantile(draws, 0.025)) / 2)  # type: ignore[return-value]


def bootstrap_recall_udaf():
    def half_width(flags: pd.Series) -> float:
        return bootstrap_recall(flags)

    return F.pandas_udf(half_width, "double")


def passages_udtf():
    """A table function parse_passages(text) for SQL: (ordinal, raw) of gloss passages, as the native locator finds them."""
    import re

    from pyspark.sql.functions import udtf

    command = re.compile(r"(?<![A-Za-z\\])\\gll(?![A-Za-z])")

    @udtf(returnType="ordinal: int, raw: string")
    class ParsePassages:
        def eval(self, text: str):
            starts = [m.start() for m in command.finditer(text or "")]
            for i, a in enumerate(starts):
                yield i, text[a : starts[i + 1] if i + 1 < len(starts) else None]

    return ParsePassages
