"""The rendered corpus: given tables typeset as TeX files, by integer rules alone.

Each line of a document becomes a passage; what kind of passage is decided by doc_id and
line_no (``CLASSES``). The extractor sees only the TeX string.
"""

from __future__ import annotations

from pyspark.sql import Column, DataFrame, SparkSession
from pyspark.sql import functions as F

from ..constants import SEGMENTS
from ..functions.tex import let
from .io import load, spread

CLASSES = {0: "no translation", 1: "last gloss token dropped", 2: "command in prose", 3: "braced group in gloss", 4: "three tiers", 5: "other translation command", 6: "footnote and wrappers", 7: "commented out", 8: "broken translation, then citation", 9: "nested list item with label"}
PARTS, NATIONS = 200, 25


def lines(spark: SparkSession, sf_dir: str) -> DataFrame:
    """(book, doc_id, line_no from 1, line)."""
    docs = load(spark, sf_dir, "documents")
    return docs.select(F.col("source").alias("book"), "doc_id", F.posexplode(F.split("text", "\n")).alias("at", "line")).select("book", "doc_id", (F.col("at") + 1).alias("line_no"), "line")


def passage_class(doc_id: Column, line_no: Column) -> Column:
    return F.pmod(31 * doc_id + 7 * line_no, F.lit(20)).cast("int")


def _escape(c: Column) -> Column:
    """TeX specials of the given tables; a backslash, tilde or caret as a command."""
    c = F.regexp_replace(c, r"\\", "\\\\textbackslash ")
    c = F.regexp_replace(c, r"([%#$&_{}])", r"\\$1")
    return F.regexp_replace(F.regexp_replace(c, "~", r"\\textasciitilde "), r"\^", r"\\textasciicircum ")


#: What a gloss adds to its word's letters, by (position + length) mod 6; those after the sixth for lengths that 7 divides.
_PL, _TAILS = 1, ["=\\textsc{def}", "\\textsc{pl}", "-\\textsc{3sg}.\\textsc{nom}", "", "", ".PST", "=\\textsc{def}", "\\textsc{pl}", "-\\textsc{3sg}.\\textsc{nom}", "", "", ".EVIT"]


def gloss_line(line: Column, words: Column) -> Column:
    """A gloss for each word of a line, with blanks between; letters are found and lowered for the whole line at once."""
    tails = F.array(*[F.lit(t) for t in _TAILS])

    def token(word: Column, j: Column, base: Column) -> Column:
        k = F.pmod(j + F.length(word), F.lit(6))
        letters = F.when(k == _PL, "").when(base == "", "x").otherwise(base)
        return F.concat(letters, F.get(tails, F.when(F.pmod(F.length(word), F.lit(7)) == 0, k + 6).otherwise(k)))

    bases = F.split(F.lower(F.regexp_replace(line, r"[^\p{L} ]+", "")), " ")
    return let(bases, lambda b: F.array_join(F.transform(words, lambda word, j: token(word, j, F.get(b, j))), " "))


def _passage(book: Column, doc_id: Column, line_no: Column, line: Column, names: Column, nations: Column) -> Column:
    k = passage_class(doc_id, line_no)
    words = F.split(line, " ")
    first = F.substring_index(line, " ", 1)
    escaped = F.when(line.rlike(r"[\\%#$&_{}~^]"), _escape(line)).otherwise(line)
    wrapped = F.concat(F.lit("\\textbf{\\textit{"), _escape(first), F.lit("}}\\footnote{a {nested} remark}"), _escape(F.substr(line, F.length(first) + 1)))
    source = F.when(k == 6, wrapped).otherwise(escaped)
    gloss = gloss_line(line, words)
    last = F.call_function("substring_index", gloss, F.lit(" "), F.size(words) - 1)
    braced = let(gloss, lambda g: let(F.substring_index(g, " ", 1), lambda w: F.concat(F.lit("{"), w, F.lit(" also}"), F.substr(g, F.length(w) + 1))))
    glosses = F.when(k == 1, last).when(k == 3, braced).otherwise(gloss)
    j = F.pmod(doc_id + line_no, F.lit(NATIONS)).cast("int")
    name = F.element_at(nations, j + 1)
    segment = F.element_at(F.array(*[F.lit(s) for s in SEGMENTS]), F.pmod(doc_id, F.lit(len(SEGMENTS))).cast("int") + 1)
    kind = F.pmod(3 * doc_id + line_no, F.lit(5))
    note = F.when(kind == 0, name).when(kind == 1, F.substring(name, 2, 100)).when(kind == 2, F.concat(name, F.lit("/"), segment)).when(kind == 4, F.lit("Unrecorded speech"))
    head = F.when(note.isNotNull(), F.concat(F.lit("\\langinfo{"), _escape(note), F.lit("}{}{fieldnotes "), doc_id.cast("string"), F.lit("} \\\\\n"))).otherwise(F.lit(""))
    thing = F.element_at(names, F.pmod(7 * doc_id + line_no, F.lit(PARTS)).cast("int") + 1)
    m = F.pmod(doc_id + line_no, F.lit(9))
    said = F.when(m == 0, F.concat(F.lit("They don't see the "), thing, F.lit("."))).when(m == 1, F.lit("Nothing more was said.")).when(m == 2, F.concat(F.lit("They saw the "), thing, F.lit("s today."))).otherwise(F.concat(F.lit("They saw the "), thing, F.lit(" today.")))
    said = F.when(k == 8, F.regexp_replace(said, "^(\\w+) ", "$1\n")).otherwise(said)
    cite = F.when((k == 8) | (F.pmod(line_no, F.lit(4)) == 0), F.concat(F.lit(" \\citep["), line_no.cast("string"), F.lit("]{"), book, F.lit("}"))).otherwise(F.lit(""))
    command = F.when(k == 5, F.lit("\\trans")).otherwise(F.lit("\\glt"))
    translation = F.when(k == 0, F.lit("")).otherwise(F.concat(command, F.lit(" `"), said, F.lit("'"), cite, F.lit("\n")))
    tiers = F.concat(F.when(k == 4, F.lit("\\glll ")).otherwise(F.lit("\\gll ")), source, F.lit(" \\\\\n "), F.when(k == 4, F.concat(source, F.lit(" \\\\\n "))).otherwise(F.lit("")), glosses, F.lit(" \\\\\n"))
    label = F.concat(F.lit("\\label{ex:"), doc_id.cast("string"), F.lit("-"), line_no.cast("string"), F.lit("}"))
    whole = F.concat(F.when(k == 9, F.concat(F.lit("\\ea"), label, F.lit("\n\\ea "))).otherwise(F.lit("\\ea\n")), head, tiers, translation, F.when(k == 9, F.lit("\\z\n\\z")).otherwise(F.lit("\\z")))
    prose = F.lit("Readers who meet \\gll in a preamble will find it explained in the manual.")
    return F.when(k == 2, prose).when(k == 7, F.concat(F.lit("% "), F.replace(whole, F.lit("\n"), F.lit("\n% ")))).otherwise(whole)


def typeset(spark: SparkSession, sf_dir: str) -> DataFrame:
    """(book, doc_id, path, content): one TeX file for each document, each line to its last word; no shuffle.

    Part names below PARTS and the nations (fixed numbers of rows) come in as constants. The content is
    typeset once: behind the explode, tests of it don't reach the scan, where they would typeset it again.
    """
    parts = [r[0] for r in load(spark, sf_dir, "part").where(F.col("p_partkey") < PARTS).orderBy("p_partkey").select("p_name").collect()]
    nations = [r[0] for r in load(spark, sf_dir, "nation").where(F.col("n_nationkey") < NATIONS).orderBy("n_nationkey").select("n_name").collect()]
    names, places = (F.array(*[F.lit(x) for x in v]) for v in (parts, nations))
    docs = spread(load(spark, sf_dir, "documents").select(F.col("source").alias("book"), "doc_id", "text"), "doc_id")
    body = F.transform(F.split("text", "\n"), lambda line, i: _passage(F.col("book"), F.col("doc_id"), i + 1, line, names, places))
    title = F.concat(F.lit("\\chapter{Examples of "), F.col("book"), F.lit("}\n\n"))
    return docs.select("book", "doc_id", F.concat(F.col("book"), F.lit("/chapters/"), F.col("doc_id").cast("string"), F.lit(".tex")).alias("path"), F.explode(F.array(F.concat(title, F.array_join(body, "\n\n"), F.lit("\n")))).alias("content"))


def gold(spark: SparkSession, sf_dir: str) -> DataFrame:
    """(book, doc_id, line_no, class, gold): what each passage is by the rule."""
    k = passage_class(F.col("doc_id"), F.col("line_no"))
    return lines(spark, sf_dir).select("book", "doc_id", "line_no", k.alias("class"), (~k.isin(0, 1, 2, 7)).alias("gold"))


def gold_concepts(spark: SparkSession, sf_dir: str) -> DataFrame:
    """(doc_id, line_no, concept): what each passage's translation is about, by the typesetter's rule."""
    parts = load(spark, sf_dir, "part").where(F.col("p_partkey") < PARTS).select(F.col("p_partkey").alias("k"), F.col("p_name").alias("concept"))
    about = lines(spark, sf_dir).select("doc_id", "line_no", F.pmod(7 * F.col("doc_id") + F.col("line_no"), F.lit(PARTS)).alias("k")).where(F.pmod(F.col("doc_id") + F.col("line_no"), F.lit(9)) != 1)
    return about.join(F.broadcast(parts), "k").select("doc_id", "line_no", "concept")


def books(spark: SparkSession, sf_dir: str) -> DataFrame:
    """(book, book_id, title, license): even-numbered sources are grammars of a nation, odd ones are topical. One book has a licence that isn't open."""
    number = F.regexp_extract("book", r"(\d+)$", 1).cast("int")
    found = load(spark, sf_dir, "documents").select(F.col("source").alias("book")).distinct()
    title = F.when(number % 2 == 0, F.concat(F.lit("A grammar of NATION_"), number.cast("string"))).otherwise(F.concat(F.lit("Topics in description, volume "), number.cast("string")))
    return found.select("book", number.alias("book_id"), title.alias("title"), F.when(number == 13, "CC-BY-NC-4.0").otherwise("CC-BY-4.0").alias("license"))


def natural_triples(spark: SparkSession, sf_dir: str) -> DataFrame:
    """(book, doc_id, line_no, src, gls, trn): three consecutive lines as they are, without rendering.

    Neighbours are taken inside the array of a document's lines, so nothing is shuffled.
    """
    docs = load(spark, sf_dir, "documents").select(F.col("source").alias("book"), "doc_id", F.split("text", "\n").alias("ls"))
    at = F.expr("explode(CASE WHEN size(ls) >= 3 THEN sequence(1, size(ls) - 2) ELSE array() END)")
    return docs.select("book", "doc_id", "ls", at.alias("line_no")).select("book", "doc_id", "line_no", F.expr("ls[line_no - 1]").alias("src"), F.expr("ls[line_no]").alias("gls"), F.expr("ls[line_no + 1]").alias("trn"))
