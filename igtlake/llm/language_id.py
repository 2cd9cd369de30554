"""Language identification in two steps: the family first, then pairwise SVMs within it.

Features are byte bigrams and hashed byte trigrams of the lower-cased text (white space runs
as one blank), as square roots of relative frequencies, over the whole text. A linear SVM
for each family against the rest picks the family; within it one linear SVM for each pair of
languages votes, ties going to the larger summed margin. Families come from a fixed public
list; a language that it does not name is a family of its own.

The classifier is fitted on a bounded sample of labelled rows: at most ``PER_LANGUAGE`` rows of
each language (those with the smallest hashes of doc_id), and with so many languages that this
were more than ``SAMPLE`` rows, evenly fewer of each, but ``LEAST``. No language is left out.
Features are of fixed size. Every row of the input is then read whole and predicted.

Defined cases: a null text or one without letters (Unicode category L) is ``und`` with score 0; without training
rows every row is; with one learned language every other text is that language with score
1; ties go to the smaller language code; repeated rows are predicted each; an empty table
gives an empty result; further columns are ignored.
"""

from __future__ import annotations

import re
from itertools import combinations

import numpy as np
import pyarrow as pa
import pyarrow.compute as pc
import regex
from pyspark.sql import Column, DataFrame, SparkSession, Window
from pyspark.sql import functions as F

from .common import pieces

#: Training rows of each language, at most.
PER_LANGUAGE = 400
#: Rows of all languages together, about, and the fewest of a language that are kept for that.
SAMPLE, LEAST = 6400, 8
BITS = 12

#: ISO 639-1 codes of language families.
FAMILIES = {
    "germanic": "af da de en fo is lb nl nn no nb sv yi".split(),
    "romance": "ca es fr gl it oc pt ro".split(),
    "slavic": "be bg bs cs hr mk pl ru sk sl sr uk".split(),
    "indic": "as bn gu hi mr ne pa si ur".split(),
    "turkic": "az kk ky tk tr tt ug uz".split(),
    "uralic": "et fi hu".split(),
    "semitic": "am ar he mt ti".split(),
}
_FAMILY = {code: family for family, codes in FAMILIES.items() for code in codes}
_LETTER = regex.compile(r"\p{L}")
_SPACE = re.compile(rb"\s+")


def family_of(lang: str) -> str:
    return _FAMILY.get(lang, f"own:{lang}")


def features(text: str | None) -> np.ndarray | None:
    """A unit vector of 2 * 2**BITS numbers; None without letters."""
    if not text or not _LETTER.search(text):
        return None
    b = np.frombuffer(b" " + _SPACE.sub(b" ", text.lower().encode("utf-8", "replace")) + b" ", np.uint8).astype(np.uint32)
    size, mask = 1 << BITS, np.uint32((1 << BITS) - 1)
    two = (b[:-1] << np.uint32(8)) | b[1:]
    three = (two[:-1] << np.uint32(8)) | b[2:]
    fold = lambda x, odd: ((x * np.uint32(odd)) >> np.uint32(32 - BITS)) & mask
    counts = np.bincount(np.concatenate([fold(two, 2654435761), fold(three, 2246822519) + np.uint32(size)]), minlength=2 * size)
    root = np.sqrt(counts)
    return (root / np.linalg.norm(root)).astype(np.float32)


def fit_svm(gram: np.ndarray, y: np.ndarray, steps: int = 150, ridge: float = 1e-3) -> np.ndarray:
    """A linear SVM with squared hinge loss, classes weighted alike, by accelerated gradient steps.

    ``gram`` holds the inner products of the rows, y is 1 or -1; the weights come as
    coefficients of the rows, whose sum is the bias.
    """
    weight = np.where(y > 0, 0.5 / max((y > 0).sum(), 1), 0.5 / max((y < 0).sum(), 1))
    a = v = np.zeros(len(y))
    rate = 1 / (4 + ridge)  # rows are unit vectors and a one for the bias
    for i in range(steps):
        slack = np.maximum(1 - y * (gram @ v + v.sum()), 0)
        new = v + rate * (2 * weight * y * slack - ridge * v)
        a, old = new, a
        v = a + i / (i + 3) * (a - old)
    return a


class Model:
    """Weights of all SVMs as the columns of one matrix, and what each column decides."""

    def __init__(self, x: np.ndarray, langs: list[str]):
        self.langs = sorted(set(langs))
        y = np.array([self.langs.index(v) for v in langs], int)
        fam = [family_of(v) for v in self.langs]
        self.families = sorted(set(fam))
        self.members = [[i for i, f in enumerate(fam) if f == name] for name in self.families]
        of_family = np.array([self.families.index(fam[i]) for i in y], int) if len(y) else y
        gram = (x @ x.T).astype(np.float64)
        fits = [(x, fit_svm(gram, np.where(of_family == k, 1.0, -1.0))) for k in range(len(self.families))] if len(self.families) > 1 else []
        self.pairs = [(k, a, b) for k, own in enumerate(self.members) for a, b in combinations(own, 2)]
        for _, a, b in self.pairs:
            rows = np.flatnonzero((y == a) | (y == b))
            fits.append((x[rows], fit_svm(gram[np.ix_(rows, rows)], np.where(y[rows] == a, 1.0, -1.0))))
        self.w = np.column_stack([c.astype(np.float32) @ z for z, c in fits]) if fits else np.zeros((2 << BITS, 0), np.float32)
        self.b = np.array([c.sum() for _, c in fits])

    def predict(self, x: np.ndarray) -> tuple[np.ndarray, np.ndarray]:
        """Indices of languages, and scores: the family's and the pairs' logistic margins multiplied."""
        margins = x @ self.w + self.b
        n = len(self.families) if len(self.families) > 1 else 0
        family = margins[:, :n].argmax(axis=1) if n else np.zeros(len(x), int)
        squash = lambda m: 1 / (1 + np.exp(-4 * np.clip(m, -10, 10)))
        score = squash(margins[np.arange(len(x)), family]) if n else np.ones(len(x))
        lang = np.array([own[0] for own in self.members], int)[family] if len(x) else family
        for k, own in enumerate(self.members):
            rows = np.flatnonzero(family == k)
            if len(own) > 1 and len(rows):
                votes, least = np.zeros((len(rows), len(self.langs), 2)), np.full((len(rows), len(self.langs)), np.inf)
                for c, (_, a, b) in ((n + c, p) for c, p in enumerate(self.pairs) if p[0] == k):
                    m = margins[rows, c]
                    votes[:, a] += np.column_stack([m > 0, m])
                    votes[:, b] += np.column_stack([m <= 0, -m])
                    least[:, a], least[:, b] = np.minimum(least[:, a], m), np.minimum(least[:, b], -m)
                rank = votes[:, own, 0] + 0.4 * np.tanh(votes[:, own, 1] / 10)
                best = np.array(own)[rank.argmax(axis=1)]
                lang[rows] = best
                score[rows] *= squash(least[np.arange(len(rows)), best])
        return lang, score


def _vectors(batches):
    for batch in pieces(batches, 500):
        rows = [features(t) for t in batch.column(1).to_pylist()]
        keep = pa.array([r is not None for r in rows], pa.bool_())
        yield pa.RecordBatch.from_arrays([batch.column(0).filter(keep), pa.array([r.astype(np.float16).tobytes() for r in rows if r is not None], pa.binary())], names=["lang", "x"])


def fit(docs: DataFrame, train: Column) -> Model:
    """The model from rows of ``docs`` (doc_id, text, lang) where ``train`` holds and lang is not null.

    doc_id decides only which rows are sampled. A language's rows are ranked after a
    pre-selection by hash, which keeps the sort small.
    """
    known = docs.where(train & F.col("lang").isNotNull())
    counts = {r["lang"]: r["n"] for r in known.groupBy("lang").agg(F.count(F.lit(1)).alias("n")).collect()}  # a row a language
    if not counts:
        return Model(np.zeros((0, 2 << BITS), np.float32), [])
    most = min(PER_LANGUAGE, max(LEAST, SAMPLE // len(counts)))
    shares = F.create_map(*[F.lit(x) for lang, n in sorted(counts.items()) for x in (lang, min(1.0, (2 * most + 50) / n))])  # twice the rows wanted
    some = known.withColumn("at", F.pmod(F.xxhash64("doc_id"), F.lit(1 << 30)) / float(1 << 30)).where(F.col("at") < shares[F.col("lang")])  # a hash that is uniform on 0..1
    some = some.withColumn("rank", F.row_number().over(Window.partitionBy("lang").orderBy("at", "doc_id"))).where(F.col("rank") <= most)
    rows = some.select("lang", "text").mapInArrow(_vectors, "lang string, x binary").toArrow()
    x = np.array([np.frombuffer(v, np.float16) for v in rows["x"].to_pylist()], np.float32).reshape(-1, 2 << BITS)
    langs = rows["lang"].to_pylist()
    order = np.argsort(np.array([f"{a}\0" for a in langs]), kind="stable") if langs else []
    return Model(x[order], [langs[i] for i in order])


def language_id(spark: SparkSession, docs: DataFrame, model: Model) -> DataFrame:
    """(doc_id, lang_pred, score) for each row of ``docs`` (doc_id, text)."""
    shared = spark.sparkContext.broadcast(model)

    def run(batches):
        m = shared.value
        for batch in pieces(batches, 1000):
            rows = [features(t) for t in batch.column(1).to_pylist()]
            some = [i for i, r in enumerate(rows) if r is not None] if m.langs else []
            lang, score = np.full(batch.num_rows, len(m.langs)), np.zeros(batch.num_rows)
            for at in range(0, len(some), 250):
                part = some[at : at + 250]
                lang[part], score[part] = m.predict(np.array([rows[i] for i in part]))
            names = pa.array([*m.langs, "und"])
            yield pa.RecordBatch.from_arrays([batch.column(0), pc.take(names, pa.array(lang)), pa.array(score)], names=["doc_id", "lang_pred", "score"])

    return docs.select(F.col("doc_id").cast("long").alias("doc_id"), F.col("text").cast("string").alias("text")).mapInArrow(run, "doc_id long, lang_pred string, score double")
