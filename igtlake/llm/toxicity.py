"""Toxicity: two class-conditional Kneser-Ney models compared per symbol.

Words (runs of letters and their marks, lower-cased) are read as byte sequences between
boundary marks, so that punctuation, digits and capitals around a word hide nothing. For
each class the model holds absolute-discounted counts of eight-byte expressions; both
classes back off to one shared Kneser-Ney hierarchy of continuation counts (orders seven to
one, then uniform), so an
expression that is rare in both classes says nothing about either. The log-likelihood ratio
of a text is divided by its symbols. As a short outburst in a long text vanishes in the
mean, the largest ratio of a word, and the logarithm of the summed excess of its strong
words, stand beside it. A logistic calibration on rows that the counts leave out maps the
three to 0..1.

Counts come from all training rows but those few: each task sums what it has read and only
sums are shuffled. All ratios stay in a written table, and no expression is dropped at any size of
input. While the table has at most ``WHOLE`` rows it is broadcast. A larger one meets the
expressions of the corpus's distinct words in a join, which gives a ratio for each word; the
commonest words, at most ``COMMON``, are then broadcast, and each document's other words are
joined with their ratios (there, words are told apart by 64-bit hashes). The bounds change
only where a ratio is looked up, not what is found.

Defined cases: a null or blank text scores what the class shares alone say (the
calibration at no evidence); without training rows of both classes every score is 0.
Repeated rows are scored each; an empty table gives an empty result. Labels, lang, source
and doc_id never enter a score.
"""

from __future__ import annotations

import numpy as np
import pyarrow as pa
import pyarrow.compute as pc
from pyspark.sql import Column, DataFrame, SparkSession, Window
from pyspark.sql import functions as F

from .common import Workspace, narrow, pieces, word_hashes, words_of

ORDER, DISCOUNT = 8, 0.75
#: Ratios of expressions, at most, that are broadcast (12 bytes each), else ratios of words.
WHOLE, COMMON = 1 << 22, 1 << 21
#: A word whose ratio is above this counts as strong evidence by the excess.
STRONG = 4.0
#: Symbols without evidence that every text is taken to have besides its own, so that a word or two decide little.
NEUTRAL = 100
FEATURES = ("mean_llr", "top_llr", "strong_llr")
#: Labelled rows, about, that the calibration reads: those with the smallest hashes of doc_id. All others are counted.
CALIBRATION_ROWS = 20_000
#: Marks the code of a context: no byte of UTF-8 is 255, so no expression of eight bytes has it on top.
CONTEXT = 0xFF << 56


def letter_words(texts: pa.Array) -> tuple[np.ndarray, np.ndarray, pa.Array]:
    """Offsets (rows + 1), the words of each text as indices, and the distinct words."""
    offsets, flat = words_of(texts)
    coded = flat.dictionary_encode()
    spaced = pc.utf8_trim_whitespace(pc.replace_substring_regex(pc.utf8_lower(coded.dictionary), r"[^\pL\pM]+", " "))
    lists = pc.split_pattern(spaced, " ")
    some = np.asarray(pc.greater(pc.binary_length(spaced), 0))
    each = np.where(some, np.asarray(pc.list_value_length(lists)), 0).astype(np.int64)  # an empty string is split into one
    parts = lists.filter(pa.array(some)).flatten().dictionary_encode()
    first, part = np.cumsum(each) - each, parts.indices.to_numpy()
    index = coded.indices.to_numpy()
    n = each[index]
    at = np.concatenate([[0], np.cumsum(n)])
    return at[offsets], part[np.repeat(first[index] - at[:-1], n) + np.arange(at[-1])], parts.dictionary


def _codes(words: list[bytes]) -> tuple[np.ndarray, np.ndarray]:
    """The last ORDER bytes at each symbol of ` word `, packed; and each word's first symbol."""
    sizes = np.fromiter(map(len, words), np.int64, len(words)) + 2
    flat = np.frombuffer(b"".join(b" %b " % w for w in words), np.uint8).astype(np.uint64)
    starts = np.concatenate([[0], np.cumsum(sizes)[:-1]]).astype(np.int64)
    inside = np.arange(len(flat)) - np.repeat(starts, sizes)
    code = np.zeros(len(flat), np.uint64)
    for j in range(min(ORDER, len(flat))):
        back = flat[: len(flat) - j] << np.uint64(8 * j)
        code[j:] |= np.where(inside[j:] >= j, back, np.uint64(0))
    return code[inside > 0], starts - np.arange(len(words))


def _summed(code: np.ndarray, counts: np.ndarray) -> tuple[np.ndarray, np.ndarray]:
    """Sorted distinct codes and the sums of their (toxic, ordinary) counts."""
    order = np.argsort(code, kind="stable")
    code, counts = code[order], counts[order]
    first = np.flatnonzero(np.concatenate([[True], code[1:] != code[:-1]])) if len(code) else np.zeros(0, np.int64)
    return code[first], np.add.reduceat(counts, first) if len(first) else counts


def _counting(batches):
    """Sums per expression of what this task has read: small pieces are summed first, then put together."""
    held: list[tuple[np.ndarray, np.ndarray]] = []
    for batch in pieces(batches, 400):
        offsets, index, words = letter_words(batch.column(0))
        if not len(index):
            continue
        toxic = np.repeat(batch.column(1).to_numpy(zero_copy_only=False), np.diff(offsets)).astype(np.int64)
        words = words.cast(pa.binary()).to_pylist()
        per_word = np.stack([np.bincount(index, toxic, len(words)), np.bincount(index, 1 - toxic, len(words))], axis=1).astype(np.int32)
        code, first = _codes(words)
        held.append(_summed(code, np.repeat(per_word, np.diff(np.append(first, len(code))), axis=0)))
        if len(held) > 8:
            held = [_summed(np.concatenate([k for k, _ in held]), np.concatenate([c for _, c in held]))]
    keys, sums = _summed(np.concatenate([k for k, _ in held]), np.concatenate([c for _, c in held])) if held else (np.zeros(0, np.uint64), np.zeros((0, 2), np.int32))
    yield pa.RecordBatch.from_arrays([pa.array(keys.astype(np.int64)), pa.array(sums[:, 0].astype(np.int64)), pa.array(sums[:, 1].astype(np.int64))], names=["code", "t", "o"])


def _marked(context: Column) -> Column:
    return context + F.lit(CONTEXT - (1 << 64))  # as a signed number


def _counts_of_counts(grams: DataFrame) -> dict[str, list[int]]:
    """How many expressions each class holds once, twice, three and four times."""
    row = grams.agg(*[F.count_if(F.col(x) == i).alias(f"{x}{i}") for x in "to" for i in (1, 2, 3, 4)]).first()
    return {x: [row[f"{x}{i}"] for i in (1, 2, 3, 4)] for x in "to"}


def discounts(n: list[int]) -> tuple[float, float, float]:
    """What to take from counts of one, two and more, from counts of counts; 0.75 of each where they can't tell."""
    if min(n) == 0:
        return (DISCOUNT, 2 * DISCOUNT, 3 * DISCOUNT)
    y = n[0] / (n[0] + 2 * n[1])
    return tuple(min(max(i - (i + 1) * y * n[i] / n[i - 1], 0.5 * i), 0.98 * i) for i in (1, 2, 3))  # type: ignore[return-value]


def ratios(ws: Workspace, counted: DataFrame) -> DataFrame:
    """(code, llr) of expressions and, marked by CONTEXT, of contexts, from (code, t, o) sums."""
    grams = ws.keep(counted.groupBy("code").agg(F.sum("t").alias("t"), F.sum("o").alias("o")), "grams")
    suffix = lambda n: F.col("code").bitwiseAND(F.lit((1 << 8 * n) - 1))
    levels, above = {}, grams.select("code")
    for n in range(ORDER - 1, 0, -1):
        above = ws.keep(above.groupBy(suffix(n).alias("code")).agg(F.count(F.lit(1)).alias("c")), f"types{n}")
        levels[n] = above
    lower: DataFrame | None = None
    context = F.shiftrightunsigned("code", 8)
    for n in range(1, ORDER):
        over = Window.partitionBy("ctx")
        level = levels[n].withColumn("ctx", context).select("code", "c", F.sum("c").over(over).alias("total"), F.count(F.lit(1)).over(over).alias("types"))
        if lower is None:
            level = level.withColumn("p", F.lit(1 / 256))
        else:
            level = level.withColumn("short", suffix(n - 1)).join(lower.toDF("short", "p"), "short", "left").fillna(1 / 256, ["p"])
        lower = level.select("code", ((F.greatest(F.col("c") - DISCOUNT, F.lit(0.0)) + DISCOUNT * F.col("types") * F.col("p")) / F.col("total")).alias("p"))
    over = Window.partitionBy("ctx")
    full = grams.withColumn("ctx", context)
    cuts = {x: discounts(row) for x, row in _counts_of_counts(grams).items()}
    cut = lambda x: F.when(F.col(x) == 0, F.lit(0.0)).when(F.col(x) == 1, F.lit(cuts[x][0])).when(F.col(x) == 2, F.lit(cuts[x][1])).otherwise(F.lit(cuts[x][2]))
    for x in ("t", "o"):
        full = full.withColumn(f"{x}_all", F.sum(x).over(over)).withColumn(f"{x}_cut", F.sum(cut(x)).over(over))
    full = full.withColumn("short", suffix(ORDER - 1)).join(lower.toDF("short", "p"), "short", "left").fillna(1 / 256, ["p"])
    spare = lambda x: F.when(F.col(f"{x}_all") == 0, F.lit(1.0)).otherwise(F.col(f"{x}_cut") / F.col(f"{x}_all"))
    prob = lambda x: F.when(F.col(f"{x}_all") == 0, F.col("p")).otherwise((F.col(x) - cut(x)) / F.col(f"{x}_all") + spare(x) * F.col("p"))
    full = ws.keep(full.select("code", "ctx", F.log(prob("t") / prob("o")).alias("llr"), F.log(spare("t") / spare("o")).alias("base")), "full")
    ws.drop("grams", *(f"types{n}" for n in range(1, ORDER)))
    return full.select("code", "llr").unionAll(full.groupBy(_marked(F.col("ctx")).alias("code")).agg(F.first("base").alias("llr")))


def _vocabulary(batches):
    """Distinct words of each piece, their hashes and how often they stand there."""
    for batch in pieces(batches):
        _, index, words = letter_words(batch.column(0))
        if len(index):
            yield pa.RecordBatch.from_arrays([pa.array(word_hashes(words).view(np.int64)), words, pa.array(np.bincount(index, minlength=len(words)))], names=["key", "word", "uses"])


def _expressions(batches):
    """The distinct expressions of each word, and how often the word has each."""
    for batch in pieces(batches, 4000):
        code, first = _codes(batch.column("word").cast(pa.binary()).to_pylist())
        of = np.repeat(np.arange(batch.num_rows), np.diff(np.append(first, len(code))))
        order = np.lexsort((code, of))
        code, of = code[order], of[order]
        start = np.flatnonzero(np.concatenate([[True], (code[1:] != code[:-1]) | (of[1:] != of[:-1])]))
        at = pa.array(of[start])
        yield pa.RecordBatch.from_arrays([batch.column("key").take(at), batch.column("uses").take(at), pa.array(code[start].astype(np.int64)), pa.array(np.diff(np.append(start, len(code))))], names=["key", "uses", "code", "times"])


def word_ratios(ws: Workspace, docs: DataFrame, table: DataFrame) -> DataFrame:
    """(key, uses, llr) of each distinct word of ``docs``; an unknown expression falls back to its context, then to 0."""
    words = docs.select("text").mapInArrow(_vocabulary, "key long, word string, uses long").groupBy("key", "word").agg(F.sum("uses").alias("uses"))
    inside = ws.keep(words.mapInArrow(_expressions, "key long, uses long, code long, times long"), "inside")
    contexts = table.select(F.col("code").alias("ctx"), F.col("llr").alias("base"))
    found = inside.select("code").distinct().join(table, "code", "left").withColumn("ctx", _marked(F.shiftrightunsigned("code", 8))).join(contexts, "ctx", "left")
    found = found.select("code", F.coalesce("llr", "base", F.lit(0.0)).alias("llr"))
    out = ws.keep(inside.join(found, "code").groupBy("key").agg(F.max("uses").alias("uses"), F.sum(F.col("times") * F.col("llr")).alias("llr")), "words")
    ws.drop("inside")
    return out


def least_uses(words: DataFrame, most: int) -> int:
    """A power of two: at most ``most`` words stand at least so often. 0 if that holds of all words."""
    held, cut = 0, None
    for bits, n in sorted(words.groupBy(F.length(F.bin("uses")).alias("bits")).count().collect(), reverse=True):
        if held + n > most:
            return 1 << bits if cut is None else cut
        held, cut = held + n, 1 << (bits - 1)
    return 0


def _found(keys: np.ndarray, values: np.ndarray, at: np.ndarray) -> tuple[np.ndarray, np.ndarray]:
    """Which of ``at`` are among the sorted keys, and their values (0 for the others)."""
    if not len(keys):
        return np.zeros(len(at), bool), np.zeros(len(at))
    i = np.minimum(np.searchsorted(keys, at), len(keys) - 1)
    hit = keys[i] == at
    return hit, np.where(hit, values[i].astype(np.float64), 0.0)


def _by_expression(keys, values, words: pa.Array) -> tuple[np.ndarray, np.ndarray]:
    """Every word's ratio, from a table of all expressions and contexts."""
    code, first = _codes(words.cast(pa.binary()).to_pylist())
    hit, llr = _found(keys, values, code)
    miss = np.flatnonzero(~hit)
    llr[miss] = _found(keys, values, (code[miss] >> np.uint64(8)) + np.uint64(CONTEXT))[1]
    return np.ones(len(words), bool), np.add.reduceat(llr, first)


def _by_word(keys, values, words: pa.Array) -> tuple[np.ndarray, np.ndarray]:
    """Which words are in a table of words, and their ratios."""
    return _found(keys, values, word_hashes(words))


def _summing(table, look):
    """Sums over the words of each text that ``look`` finds in the table, and the list of its other words."""

    def run(batches):
        keys, values = table.value
        for batch in pieces(batches, 400):
            at_text = batch.schema.get_field_index("text")
            offsets, index, words = letter_words(batch.column(at_text))
            total, top, over = (np.zeros(batch.num_rows) for _ in range(3))
            symbols, rest_at = np.zeros(batch.num_rows, np.int64), np.zeros(batch.num_rows + 1, np.int32)
            rest = pa.StructArray.from_arrays([pa.array([], pa.int64()), pa.array([], pa.int64())], names=["key", "n"])
            if len(index):
                hit, llr = look(keys, values, words)
                each = llr[index]
                some = np.flatnonzero(np.diff(offsets) > 0)
                a = offsets[some]
                total[some] = np.add.reduceat(each, a)
                symbols[some] = np.add.reduceat((pc.binary_length(words).to_numpy().astype(np.int64) + 1)[index], a)
                top[some] = np.maximum(np.maximum.reduceat(each, a), 0)
                over[some] = np.add.reduceat(np.maximum(each - STRONG, 0), a)
                if not hit.all():
                    other = ~hit[index]
                    pair, n = np.unique(np.repeat(np.arange(batch.num_rows), np.diff(offsets))[other] * len(words) + index[other], return_counts=True)
                    rest_at = np.searchsorted(pair // len(words), np.arange(batch.num_rows + 1)).astype(np.int32)
                    rest = pa.StructArray.from_arrays([pa.array(word_hashes(words)[pair % len(words)].view(np.int64)), pa.array(n)], names=["key", "n"])
            kept = [i for i in range(batch.num_columns) if i != at_text]
            yield pa.RecordBatch.from_arrays(
                [*(batch.column(i) for i in kept), pa.array(total), pa.array(symbols), pa.array(top), pa.array(over), pa.ListArray.from_arrays(pa.array(rest_at), rest)],
                names=[*(batch.schema.names[i] for i in kept), "total", "symbols", "top", "over", "rest"])

    return run


def features(ws: Workspace, docs: DataFrame, table, look, rare: DataFrame | None, name: str) -> DataFrame:
    """The columns of ``docs`` but ``text``, and FEATURES; words not in the broadcast ``table`` are joined with ``rare``."""
    if rare is not None:
        docs = docs.withColumn("row", F.monotonically_increasing_id())
    kept = [f for f in docs.schema if f.name != "text"]
    schema = "".join(f"{f.name} {f.dataType.simpleString()}, " for f in kept) + "total double, symbols long, top double, over double, rest array<struct<key: long, n: long>>"
    sums = docs.mapInArrow(_summing(table, look), schema)
    total, top, over = F.col("total"), F.col("top"), F.col("over")
    if rare is not None:
        sums = ws.keep(sums, name)
        n, llr = F.col("n"), F.col("llr")
        more = sums.select("row", F.inline("rest")).join(rare.select("key", "llr"), "key").groupBy("row").agg(F.sum(n * llr).alias("total2"), F.max("llr").alias("top2"), F.sum(n * F.greatest(llr - STRONG, F.lit(0.0))).alias("over2"))
        sums = sums.join(more, "row", "left").fillna(0.0, ["total2", "top2", "over2"])
        total, top, over = total + F.col("total2"), F.greatest(top, F.col("top2")), over + F.col("over2")
    return sums.select(*(f.name for f in kept if f.name != "row"), (total / (F.col("symbols") + NEUTRAL)).alias("mean_llr"), top.alias("top_llr"), F.log1p(over).alias("strong_llr"))


def calibrate(x: np.ndarray, y: np.ndarray, steps: int = 60) -> np.ndarray:
    """Weights of a ridge logistic regression on 1 and the features, by Newton's method."""
    scale = np.maximum(np.abs(x).max(axis=0), 1e-9)
    z = np.column_stack([np.ones(len(x)), x / scale])
    w, ridge = np.zeros(z.shape[1]), np.diag([1e-6] + [1e-2] * x.shape[1])
    for _ in range(steps):
        p = 1 / (1 + np.exp(-np.clip(z @ w, -30, 30)))
        h = (z * (p * (1 - p))[:, None]).T @ z + ridge
        w += np.clip(np.linalg.solve(h, z.T @ (y - p) - ridge @ w), -3, 3)
    return w / np.concatenate([[1], scale])


def toxicity(spark: SparkSession, docs: DataFrame, labels: DataFrame, *, train: Column, fold: Column) -> DataFrame:
    """(doc_id, held_out, score, predicted) for each row of ``docs`` (doc_id, text).

    ``train`` says which rows' labels (doc_id, toxic) may be learned; of those, rows where
    ``fold`` holds calibrate (about CALIBRATION_ROWS of them) and all others are counted. Both are conditions on doc_id.
    """
    ws = Workspace(spark, "toxicity")
    docs = docs.select(F.col("doc_id").cast("long").alias("doc_id"), F.col("text").cast("string").alias("text"))
    known = ws.keep(labels.where(train & F.col("toxic").isNotNull()).groupBy("doc_id").agg((F.max("toxic") > 0).cast("int").alias("toxic")), "labels")
    labelled = docs.join(narrow(spark, known), "doc_id")
    n = known.where(fold).count()
    at = F.pmod(F.xxhash64("doc_id"), F.lit(1 << 30))
    told_at = fold & (at < int(min(1.0, CALIBRATION_ROWS / max(n, 1)) * (1 << 30)))
    counted = labelled.where(~told_at).select("text", "toxic").mapInArrow(_counting, "code long, t long, o long")
    table = ratios(ws, counted)
    size, rare, look = table.count(), None, _by_expression
    held = table
    if size > WHOLE:
        words = word_ratios(ws, docs, table)
        ws.drop("full")  # only the words' ratios are read from here on
        cut = least_uses(words, COMMON)
        rare = words.where(F.col("uses") < cut) if cut else None
        held, look = words.where(F.col("uses") >= cut).select("key", "llr"), _by_word
    held = held.withColumn("llr", F.col("llr").cast("float")).toArrow()
    keys, values = held[0].to_numpy().view(np.uint64), held[1].to_numpy()
    order = np.argsort(keys)
    shared = spark.sparkContext.broadcast((keys[order], values[order]))

    told = features(ws, labelled.where(told_at).select("doc_id", "text", "toxic"), shared, look, rare, "told")
    rows = told.select("toxic", *FEATURES).orderBy("toxic", *FEATURES).toArrow()
    y = rows["toxic"].to_numpy()
    if size and 0 < y.sum() < len(y):
        w = calibrate(np.column_stack([rows[c].to_numpy() for c in FEATURES]), y)
        z = sum((float(v) * F.col(c) for c, v in zip(FEATURES, w[1:], strict=True)), F.lit(float(w[0])))
        score = 1 / (1 + F.exp(-F.greatest(F.least(z, F.lit(50.0)), F.lit(-50.0))))
    else:
        score = F.lit(0.0)
    out = features(ws, docs, shared, look, rare, "sums").withColumn("score", score)
    return out.select("doc_id", (~F.coalesce(train, F.lit(False))).alias("held_out"), "score", (F.col("score") >= 0.5).cast("int").alias("predicted"), *FEATURES)
