"""Extraction: TeX files to passages, a verdict for each, and word-aligned examples.

One narrow pass: a cheap test for the command, a regular expression that cuts passages out,
then expressions on each. Explode boundaries keep Catalyst from copying the long expressions
into every use.
"""

from __future__ import annotations

from dataclasses import dataclass
from functools import reduce
from operator import or_

from pyspark.sql import Column, DataFrame
from pyspark.sql import functions as F

from ..functions import tex
from ..functions.mint import dedup, mint_id
from ..functions.tex import let

REASONS = ("commented", "no_gloss_line", "no_translation", "count_mismatch", "retained")


@dataclass(frozen=True)
class ExtractOptions:
    """``tiers``: 2, or 3 to read the three-tier command as well (first and last tier count)."""

    tiers: int = 2
    group_braces: bool = False
    translation_commands: tuple[str, ...] = ("glt",)
    smallcaps: str = "upper"
    keep_commented: bool = False
    strip: bool = True
    id_digits: int = 10

    @property
    def command(self) -> str:
        return r"\\gll(?<![A-Za-z\\]\\gll)" + ("l?" if self.tiers == 3 else "") + "(?![A-Za-z])"


def count_gloss_commands(c: Column, options: ExtractOptions = ExtractOptions()) -> Column:
    """Gloss commands in a text, commented ones included; longer commands don't count."""
    return F.regexp_count(c, F.lit(options.command)).cast("long")


def _once(df: DataFrame, name: str, value: Column) -> DataFrame:
    """A column that is computed once, however often it is used."""
    return df.withColumn(name, F.explode(F.array(value)))


def _found(c: Column, options: ExtractOptions) -> Column:
    """The passages in a text, as ``locate_passages`` says; each stands within lines that no blank line parts."""
    note = r"(?:[^\n]*\\langinfo[^\n]*\n)?"
    stop = rf"\n[ \t]*\n|\n[^\n]*\\langinfo|{options.command}|\\z(?![A-Za-z])|\\end\{{"
    rest = rf"[^\n\\]*+(?:(?!{stop})[\n\\][^\n\\]*+)*+"  # each stop begins with a line's end or a backslash
    pattern = rf"(?sm)(?:^|\G){note}[^\n]*?{options.command}{rest}"  # from a line's start or the passage before: no line is scanned from each of its characters
    return F.regexp_extract_all(c, F.lit(pattern), F.lit(0))


def locate_passages(files: DataFrame, options: ExtractOptions = ExtractOptions()) -> DataFrame:
    """(book, doc_id, path, ordinal, raw): from the language note, if one stands just before, to the passage's end.

    It ends before the next command or note, an environment's end, or a blank line.
    """
    found = files.where(F.contains("content", F.lit("\\gll")))
    return found.select("book", "doc_id", "path", F.posexplode(_found(F.col("content"), options)).alias("ordinal", "raw"))


def _located_for(files: DataFrame, by_tiers: dict[int, ExtractOptions]) -> DataFrame:
    """(tiers, raw): the passages that each option locates, with null for ``tiers`` where they are the same for all.

    They differ only between blank lines that hold the three-tier command.
    """
    if len(by_tiers) == 1:
        return locate_passages(files, *by_tiers.values()).select(F.lit(None).cast("int").alias("tiers"), "raw")
    whole = files.where(F.contains("content", F.lit("\\gll"))).select(F.posexplode(F.split("content", r"\n[ \t]*\n")).alias("at", "block")).where(F.contains("block", F.lit("\\gll")))
    found = lambda o, tiers: F.transform(_found(F.col("block"), o), lambda raw: F.struct(F.lit(tiers).cast("int").alias("tiers"), raw.alias("raw")))
    apart = F.concat(*[found(o, tiers) for tiers, o in by_tiers.items()])
    return whole.select(F.posexplode(F.when(F.contains("block", F.lit("\\glll")), apart).otherwise(found(by_tiers[3], None))).alias("ordinal", "p")).select("p.tiers", "p.raw")


def _headed(passages: DataFrame, command: Column) -> DataFrame:
    """Adds what stands before the command, whether that comments it out, the body without comments, and whether the command has three tiers."""
    df = _once(passages, "parts", F.split("raw", command, 2))
    part = lambda i: F.coalesce(F.when(F.size("parts") == 2, F.get("parts", F.lit(i))), F.lit(""))
    long = F.octet_length("raw") - F.octet_length(part(0)) - F.octet_length(part(1)) == 5
    df = df.select(*passages.columns, part(0).alias("before"), part(1).alias("after"), ((F.size("parts") == 2) & long).alias("three"))
    df = df.withColumn("commented", F.element_at(F.split("before", "\n"), -1).rlike(r"(?:^|[^\\])%"))
    plain = F.when(F.col("commented"), F.regexp_replace("after", r"(?m)^[ \t]*%[ \t]?", "")).otherwise(F.col("after"))
    return _once(df, "body", tex.uncomment(plain)).drop("after")


def _tiers(body: Column, three: Column, commands: tuple[str, ...]) -> Column:
    """struct<source, gloss, translation> as they stand in a body; the last two are null where they are missing."""
    ends = "|".join(commands)

    def tiers(cut: Column) -> Column:
        at = F.when(three, 2).otherwise(1)
        return let(F.split(F.get(cut, F.lit(0)), r"\\\\\s*"), lambda t: F.struct(F.get(t, F.lit(0)).alias("source"), F.when(F.size(t) > at + 1, F.get(t, at)).alias("gloss"), F.get(cut, F.lit(1)).alias("translation")))

    return let(F.split(body, rf"\\(?:{ends})(?![A-Za-z])", 2), tiers)


def split_passage(passages: DataFrame, options: ExtractOptions = ExtractOptions()) -> DataFrame:
    """Adds what a passage is made of: commented, note and its parts, tiers, translation, citation."""
    df = _once(_headed(passages, F.lit(options.command)), "cut", _tiers(F.col("body"), F.col("three"), options.translation_commands))
    note = lambda i: F.nullif(F.trim(F.regexp_extract("before", r"\\langinfo\{([^{}]*)\}\{([^{}]*)\}\{([^{}]*)\}", i)), F.lit(""))
    return df.select(
        *[c for c in passages.columns], "commented",
        F.struct(tex.strip_markup(note(1)).alias("name"), note(2).alias("detail"), note(3).alias("citation")).alias("note"),
        F.col("cut.source").alias("source_raw"), F.col("cut.gloss").alias("gloss_raw"),
        F.regexp_replace("cut.translation", r"\\cite[a-z]*\*?(?:\[[^\]]*\])*\{[^{}]*\}", "").alias("translation_raw"),
        F.nullif(F.regexp_extract("body", r"\\cite[a-z]*\*?(?:\[[^\]]*\])*\{([^{}]*)\}", 1), F.lit("")).alias("citation"),
    )


def missing_part(commented: Column, gloss: Column, translation: Column, options: ExtractOptions = ExtractOptions()) -> Column:
    """The first reason that a mandatory part gives, or null; the language note and the citation are optional."""
    skip = F.lit(False) if options.keep_commented else commented
    return F.when(skip, "commented").when(gloss.isNull(), "no_gloss_line").when(translation.isNull(), "no_translation")


def judge(files: DataFrame, options: ExtractOptions = ExtractOptions()) -> DataFrame:
    """The ledger: every passage with its verdict, and what was read from it."""
    parts = split_passage(locate_passages(files, options), options)
    strip = (lambda c, **k: tex.stripped(c, **k)) if options.strip else (lambda c, **k: F.struct(tex.blanks(c).alias("text"), F.lit(False).alias("residue")))
    df = _once(parts, "plain", F.struct(
        strip(F.coalesce("source_raw", F.lit("")), smallcaps=options.smallcaps, group_braces=options.group_braces).alias("source"),
        strip(F.coalesce("gloss_raw", F.lit("")), smallcaps=options.smallcaps, group_braces=options.group_braces).alias("gloss"),
        strip(F.coalesce("translation_raw", F.lit(""))).alias("translation"),
    ))
    df = _once(df, "line", F.struct(F.col("plain.source.text").alias("source"), F.col("plain.gloss.text").alias("gloss"), tex.clean_translation(F.col("plain.translation.text")).alias("translation"), (F.col("plain.source.residue") | F.col("plain.gloss.residue")).alias("residue")))
    df = _once(df, "tokens", F.struct(tex.tokenize(F.col("line.source")).alias("source"), tex.tokenize(F.col("line.gloss")).alias("gloss")))
    reason = F.coalesce(missing_part(F.col("commented"), F.col("gloss_raw"), F.col("translation_raw"), options), F.when(~tex.counts_agree(F.col("tokens.source"), F.col("tokens.gloss")), "count_mismatch").otherwise("retained"))
    return df.select(
        "book", "doc_id", "path", "ordinal", "raw", reason.alias("verdict"), F.translate("line.source", "\x04", " ").alias("source_line"), F.translate("line.gloss", "\x04", " ").alias("gloss_line"),
        F.col("line.translation.text").alias("translation"), F.col("line.translation.source_note").alias("source_note"),
        F.col("tokens.source").alias("source_tokens"), F.col("tokens.gloss").alias("gloss_tokens"), F.col("note.name").alias("lang_name_raw"), F.col("note.citation").alias("note_citation"), "citation",
        "line.residue",
    )


def count_retained(files: DataFrame, variants: dict[str, ExtractOptions]) -> DataFrame:
    """(variant, retained): how many passages ``judge`` retains under each of several options.

    Files are read once. A passage is cut out, split and stripped once for all options that find the same in it, and
    again only where they differ; what a verdict doesn't depend on isn't computed.
    """
    options = list(variants.values())
    by_tiers = {o.tiers: o for o in options}
    lists = list(dict.fromkeys(o.translation_commands for o in options))
    ways = sorted({(o.strip, o.smallcaps, o.group_braces) for o in options}, key=lambda w: (w[2], not w[0], w))
    command = F.lit(by_tiers[max(by_tiers)].command)
    for tiers, o in by_tiers.items():
        command = F.when(F.col("tiers") == tiers, o.command).otherwise(command)
    df = _headed(_located_for(files, by_tiers), command).select("tiers", "commented", "three", "body")
    cut = lambda i, commands: F.struct(F.lit(i).cast("int").alias("list"), _tiers(F.col("body"), F.col("three"), commands).alias("part"))
    own = set().union(*lists) - set(lists[0]).intersection(*lists)
    differ = reduce(or_, [F.contains("body", F.lit("\\" + c)) for c in sorted(own)], F.lit(False))
    cuts = F.when(differ, F.array(*[cut(i, commands) for i, commands in enumerate(lists)])).otherwise(F.array(cut(None, lists[0])))
    df = df.select("tiers", "commented", F.explode(cuts).alias("cut")).select("tiers", "commented", "cut.list", "cut.part")
    df = df.where(missing_part(F.lit(False), F.col("part.gloss"), F.col("part.translation")).isNull())
    counted = {}
    for name, o in variants.items():
        found = F.coalesce(F.col("tiers") == o.tiers, F.lit(True)) & F.coalesce(F.col("list") == lists.index(o.translation_commands), F.lit(True))
        counted[name] = found & missing_part(F.col("commented"), F.col("part.gloss"), F.col("part.translation"), o).isNull()
    of = {name: ways.index((o.strip, o.smallcaps, o.group_braces)) for name, o in variants.items()}
    for i, way in enumerate(ways):  # first those without groups; each strips again only what it may leave otherwise than one before
        strip, smallcaps, group = way
        like, grouped = (ways.index((True, smallcaps, False)), True) if (strip and group and (True, smallcaps, False) in ways[:i]) else (0, False)

        def words(name: str) -> Column:
            text = F.col(f"part.{name}")
            n = tex.count_words(tex.without_markup(text, smallcaps=smallcaps, group_braces=group) if strip else text)  # noqa: B023
            return (n if not i else F.when(tex.may_differ(text, group_braces=grouped), n).otherwise(F.col(f"way{like}.{name}"))).alias(name)  # noqa: B023

        asked = reduce(or_, [c for name, c in counted.items() if of[name] == i])
        needed = F.lit(True) if any((True, w[1], False) == way or not i for w in ways[i + 1:]) else asked
        df = _once(df, f"way{i}", F.when(needed, F.struct(words("source"), words("gloss"))))
    kept = {name: c & (F.col(f"way{of[name]}.source") == F.col(f"way{of[name]}.gloss")) for name, c in counted.items()}
    return df.agg(*[F.count_if(c).alias(name) for name, c in kept.items()]).unpivot([], list(kept), "variant", "retained")


def examples_of(ledger: DataFrame, options: ExtractOptions = ExtractOptions()) -> DataFrame:
    """Retained passages as utterances, before repeats are put together."""
    kept = ledger.where(F.col("verdict") == "retained")
    return kept.select(
        "book", mint_id(F.col("source_line"), options.id_digits).alias("utt_id"), "doc_id", "ordinal", "path", "source_line", "gloss_line", "translation",
        tex.align_words(F.col("source_tokens"), F.col("gloss_tokens")).alias("words"), F.size("source_tokens").alias("n_words"), F.length("source_line").alias("n_chars"), "lang_name_raw", "citation",
    )


def extract_examples(files: DataFrame, options: ExtractOptions = ExtractOptions(), *, unique: bool = True) -> DataFrame:
    """Files to examples of one structure; with ``unique`` one for each (book, ID), the only shuffle."""
    rows = examples_of(judge(files, options), options)
    return dedup(rows) if unique else rows


def word_tier(utterances: DataFrame) -> DataFrame:
    """(book, utt_id, doc_id, ordinal, pos, form, gloss): one row a word."""
    return utterances.select("book", "utt_id", "doc_id", "ordinal", F.inline("words"))


def morpheme_tier(words: DataFrame) -> DataFrame:
    """Words cut at ``-`` and ``=``: (…, pos, sub, form, gloss, mark, segmented).

    ``mark`` is the separator before a piece. A word whose form and gloss have different
    numbers of pieces stays whole and is not segmented.
    """
    cut = lambda c: F.split(c, "[-=]")
    df = words.withColumn("fs", cut("form")).withColumn("gs", cut("gloss")).withColumn("segmented", F.size("fs") == F.size("gs"))
    marks = F.concat(F.array(F.lit("")), F.regexp_extract_all("gloss", F.lit("[-=]"), F.lit(0)))
    whole = F.array(F.struct(F.col("form").alias("form"), F.col("gloss").alias("gloss"), F.lit("").alias("mark")))
    pieces = F.transform(F.arrays_zip(F.col("fs"), F.col("gs"), marks.alias("ms")), lambda x: F.struct(x["fs"].alias("form"), x["gs"].alias("gloss"), x["ms"].alias("mark")))
    df = df.withColumn("pieces", F.when(F.col("segmented"), pieces).otherwise(whole))
    return df.select("book", "utt_id", "doc_id", "ordinal", "pos", "segmented", F.posexplode("pieces").alias("sub", "m")).select("book", "utt_id", "doc_id", "ordinal", "pos", "sub", "m.form", "m.gloss", "m.mark", "segmented")


def bilingual_lexicon(pairs: DataFrame, *by: str, min_count: int = 1) -> DataFrame:
    """(…by, form, gloss, n): how often a form is glossed so; counts are summed before the shuffle."""
    return pairs.groupBy(*by, "form", "gloss").agg(F.count(F.lit(1)).alias("n")).where(F.col("n") >= min_count)
