"""Byte-level BPE by dynamic programming over prefixes.

For each prefix of a piece of text there is exactly one last token that the merges could
leave there. It is the token that ends at the prefix's end, whose start is a prefix with a
known last token, and that may stand behind that token: the two tokens' bytes, encoded
together, give these two tokens again. Following the last tokens backwards gives the
encoding. Appending a byte extends the table by one entry, and after an edit all entries
before it stay, so both are exact and cheap (class ``Prefix``).

Whether two tokens may be neighbours is found by walking back how each was merged: no merge
across the border may have been due earlier than the merges that built the two sides.

Defined cases: a null text is an empty one, without tokens; texts of any length are encoded
whole, in time proportional to their length; decoding gives the text's UTF-8 bytes.
"""

from __future__ import annotations

import base64
import hashlib
import re

import numpy as np
import pyarrow as pa
import pyarrow.compute as pc
import regex
from pyspark.sql import DataFrame, SparkSession
from pyspark.sql import functions as F

from .common import pieces

#: Pieces whose encoding a worker keeps; the store is emptied when full.
KEPT = 700_000


def read_ranks(path: str) -> dict[bytes, int]:
    """Token bytes and ranks of a ``.tiktoken`` file."""
    with open(path, "rb") as lines:
        return {base64.b64decode(a): int(b) for a, b in (line.split() for line in lines if line.strip())}


class Bpe:
    """The vocabulary: tokens, how each was merged, and which may be neighbours."""

    def __init__(self, ranks: dict[bytes, int]):
        self.ranks = ranks
        self.bytes_of = {i: t for t, i in ranks.items()}
        self.longest = max(map(len, ranks))
        self.parts: dict[int, tuple[int, int]] = {}
        self.merge: dict[tuple[int, int], int] = {}
        self._near: dict[tuple[int, int], bool] = {}
        tails: dict[bytes, set[int]] = {}
        for token in ranks:
            tails.setdefault(token[-3:], set()).add(len(token))
        short = {1, 2}
        self.lengths = {t: tuple(sorted(n | short, reverse=True)) for t, n in tails.items() if len(t) == 3}  # of tokens with this end
        for token, rank in sorted(ranks.items(), key=lambda x: x[1]):
            if len(token) > 1 and (two := self._split(token, rank)):
                self.parts[rank] = two
                self.merge[two] = rank

    def _split(self, token: bytes, rank: int) -> tuple[int, int] | None:
        """The two tokens that were merged into this one: what earlier merges leave of its bytes."""
        ids = [self.ranks[token[i : i + 1]] for i in range(len(token))]
        while len(ids) > 2:
            found = min((self.merge.get(p, rank), i) for i, p in enumerate(zip(ids, ids[1:], strict=False)))
            if found[0] >= rank:
                return None  # no merges lead here; the token occurs only as itself
            ids[found[1] : found[1] + 2] = [found[0]]
        return (ids[0], ids[1])

    def neighbours(self, left: int, right: int) -> bool:
        """Whether ``right`` may follow ``left``: no merge over their border comes first."""
        key = (left, right)
        if (known := self._near.get(key)) is None:
            if len(self._near) > 2_000_000:
                self._near.clear()
            known = self._near[key] = self._border(left, right)
        return known

    def _border(self, left: int, right: int) -> bool:
        due = 1 << 60  # merges of this rank or later have not happened yet at the point looked at
        while True:
            if self.merge.get((left, right), due) < due:
                return False
            # undo the later of the two sides' last merges; on the left its right half borders, on the right its left half
            if left > right:
                due, half = left, self.parts.get(left)
                if half is not None:
                    left = half[1]
                    continue
                # a single byte on the left: what remains is to undo the right side
                due = right + 1
                if (half := self.parts.get(right)) is None:
                    return True
                right = half[0]
            else:
                due, half = right + 1, self.parts.get(right)
                if half is not None:
                    right = half[0]
                    continue
                due = left
                if (half := self.parts.get(left)) is None:
                    return True
                left = half[1]

    def encode_piece(self, piece: bytes) -> list[int]:
        whole = self.ranks.get(piece)
        if whole is not None:
            return [whole]
        return self._short(piece) if len(piece) <= 64 else Prefix(self, piece).tokens()

    def _short(self, piece: bytes) -> list[int]:
        """The same table for a piece that is not kept for edits, filled from the end: only prefixes that are asked for."""
        rank, near, border, lengths = self.ranks.get, self._near.get, self.neighbours, self.lengths.get
        table: list[int | None] = [None] * (len(piece) + 1)
        size = table.copy()

        def last(end: int) -> int:
            for n in lengths(piece[end - 3 : end], (2, 1)) if end > 2 else (2, 1):
                if n < end:
                    if (token := rank(piece[end - n : end])) is not None:
                        if (before := table[end - n]) is None:
                            before = last(end - n)
                        if border(before, token) if (ok := near((before, token))) is None else ok:
                            break
                elif n == end and (token := rank(piece[:end])) is not None:
                    break
            else:
                raise ValueError("a byte is not in the vocabulary")
            table[end], size[end] = token, n
            return token

        last(len(piece))
        out, at = [], len(piece)
        while at:
            out.append(table[at])
            at -= size[at]
        out.reverse()
        return out


class Prefix:
    """The last token of every prefix of ``data``; grows by appending, shrinks by cutting."""

    def __init__(self, bpe: Bpe, data: bytes = b""):
        self.bpe, self.data, self.last = bpe, bytearray(), []
        self.append(data)

    def append(self, more: bytes) -> None:
        bpe, last = self.bpe, self.last
        ranks, at = bpe.ranks, len(self.data)
        self.data += more
        data = bytes(self.data[max(0, at - bpe.longest) :])
        off = len(self.data) - len(data)
        for end in range(at + 1, len(self.data) + 1):
            for start in range(max(0, end - bpe.longest), end):
                token = ranks.get(data[start - off : end - off])
                if token is not None and (start == 0 or bpe.neighbours(last[start - 1], token)):
                    last.append(token)
                    break
            else:
                raise ValueError("a byte is not in the vocabulary")

    def cut(self, size: int) -> None:
        """Keep the first ``size`` bytes; their entries are still right."""
        del self.data[size:], self.last[size:]

    def replace(self, start: int, end: int, new: bytes) -> None:
        """Re-encode after an edit: nothing before ``start`` is done again."""
        tail = new + bytes(self.data[end:])
        self.cut(start)
        self.append(tail)

    def tokens(self) -> list[int]:
        out, at = [], len(self.last)
        while at:
            out.append(self.last[at - 1])
            at -= len(self.bpe.bytes_of[out[-1]])
        return out[::-1]


#: Code points that the pattern library counts as letters or numbers and Unicode 16, which the
#: tokenizer libraries go by, leaves unassigned.
YOUNG = (
    "0558 058B-058C 088F 0C5C 0CDC 208F 209D-209F A7CE-A7CF A7D2 A7D4 A7DD A7E2 A7F1 AB6C-AB6D 107BB-107BF 10940-10959 "
    "10EC5-10EC7 10ED9-10EEE 11B0A 11DB0-11DDB 11DE0-11DE9 11DF1 1246F 12475-1247F 12550-12686 16EA0-16EB8 16EBB-16ED3 "
    "16FF2-16FF6 187F8-187FF 18CD6-18CDA 18D09-18D20 18D80-18DF2 18E00-19191 191A0-191D2 1B123-1B128 1B168 1D6A6 "
    "1DF1F-1DF24 1DF2B-1DF81 1DF90-1DF96 1DFCD-1DFFF 1E6C0-1E6DE 1E6E0-1E6E2 1E6E4-1E6E5 1E6E7-1E6ED 1E6F0-1E6F4 "
    "1E6FE-1E6FF 2B73A-2B73F 2B81E 2CEA2-2CEAD 323B0-33479 3D000-3FC3F"
)
_YOUNG = "".join("-".join(chr(int(x, 16)) for x in span.split("-")) for span in YOUNG.split())


class Codec:
    """Whole texts: the pattern's matches one by one, with a bounded store of known pieces."""

    def __init__(self, bpe: Bpe, pattern: str):
        self.bpe, self.known = bpe, {}
        self._gap = re.compile(r"\s\s").search
        self._usual = regex.compile(pattern).findall
        self._young = regex.compile(f"[{_YOUNG}]").search
        older = {f"\\p{{{x}}}": f"[\\p{{{x}}}--[{_YOUNG}]]" for x in "LN"}
        for old, new in older.items():
            pattern = pattern.replace(old, new)
        self._careful = regex.compile(pattern, regex.V1).findall

    def find(self, text: str) -> list[str]:
        return self._usual(text) if text.isascii() or not self._young(text) else self._careful(text)

    def _piece(self, piece: str) -> tuple[str, int, bytes]:
        ids = self.bpe.encode_piece(piece.encode())
        found = (" " + " ".join(map(str, ids)), len(ids), self.decode(ids))
        if len(piece) < 64:
            if len(self.known) >= KEPT:
                self.known.clear()
            self.known[piece] = found
        return found

    def encode(self, text: str) -> list[int]:
        return [i for piece in self.find(text) for i in self.bpe.encode_piece(piece.encode())]

    def decode(self, ids) -> bytes:
        return b"".join(map(self.bpe.bytes_of.__getitem__, ids))

    def _parts(self, text: str) -> tuple[str, int, bytes]:
        """Ids as decimals with a blank before each, their number, and the bytes they decode to."""
        get, new = self.known.get, self._piece
        parts = [get(p) or new(p) for p in self.find(text)]
        return parts[0] if len(parts) == 1 else ("".join([x[0] for x in parts]), sum([x[1] for x in parts]), b"".join([x[2] for x in parts]))

    def _chunk(self, chunk: str) -> tuple[str, int, bytes]:
        """``_parts``; no match runs from a letter into a stop or comma, so a known word before one needs no search."""
        if chunk[-1] in ".," and chunk[-2].isalpha() and (x := self.known.get(chunk[:-1])) is not None:
            y = self.known.get(chunk[-1]) or self._piece(chunk[-1])
            return (x[0] + y[0], x[1] + y[1], x[2] + y[2])
        return self._parts(chunk)

    def digest(self, text: str) -> tuple[int, str, str]:
        """Number of ids, and SHA-256 of the ids joined by blanks and of the bytes they decode to."""
        return _sealed(self._parts(text))

    def digests(self, texts: pa.Array) -> list[tuple[int, str, str]]:
        """``digest`` of each text; each distinct word of the batch is looked up once.

        Without two white spaces in a row no match of the pattern crosses the start of a
        blank, so such texts are cut at blanks; others are read as a whole.
        """
        whole = texts.to_pylist()
        plain = [i for i, t in enumerate(whole) if t and not self._gap(t)]
        out = [None if t and not self._gap(t) else self.digest(t or "") for t in whole]
        if plain:
            lists = pc.split_pattern(texts.take(pa.array(plain)), " ")
            offsets = lists.offsets.to_numpy() - lists.offsets[0].as_py()
            flat = lists.flatten()
            later = np.ones(len(flat), bool)
            later[offsets[:-1]] = False
            coded = flat.filter(pa.array(later)).dictionary_encode()
            get, new = self.known.get, self._chunk
            found = [get(c) or new(c) for c in [" " + w for w in coded.dictionary.to_pylist()]]
            sizes = np.fromiter((x[1] for x in found), np.int64, len(found))
            index, ends = coded.indices, pa.array(offsets - np.arange(len(offsets)), pa.int32())
            total = np.concatenate([[0], np.cumsum(sizes[index.to_numpy()])])[ends.to_numpy()]
            joined = [pc.binary_join(pa.ListArray.from_arrays(ends, pa.array([x[k] for x in found], kind).take(index)), sep) for k, kind, sep in ((0, pa.string(), ""), (2, pa.binary(), b""))]
            firsts = flat.take(pa.array(offsets[:-1])).to_pylist()
            for row, first, n, ids, back in zip(plain, firsts, np.diff(total).tolist(), *(j.to_pylist() for j in joined), strict=True):
                start = self._parts(first)
                out[row] = _sealed((start[0] + ids, start[1] + n, start[2] + back))
        return out


def _sealed(x: tuple[str, int, bytes]) -> tuple[int, str, str]:
    return x[1], hashlib.sha256(x[0][1:].encode()).hexdigest(), hashlib.sha256(x[2]).hexdigest()


_CODECS: dict[tuple[str, str], Codec] = {}


def _codec(shared, name: str, pattern: str) -> Codec:
    """One a worker, kept for its next tasks with the pieces it knows."""
    if (name, pattern) not in _CODECS:
        _CODECS.clear()
        _CODECS[name, pattern] = Codec(shared.value, pattern)
    return _CODECS[name, pattern]


def _shared(spark: SparkSession, path: str):
    return spark.sparkContext.broadcast(Bpe(read_ranks(path)))  # a vocabulary: it doesn't grow with the data


def encode(spark: SparkSession, docs: DataFrame, path: str, pattern: str) -> DataFrame:
    """(doc_id, ids) for each row of ``docs`` (doc_id, text)."""
    shared = _shared(spark, path)

    def run(batches):
        codec = _codec(shared, path, pattern)
        for batch in pieces(batches, 500):
            yield pa.RecordBatch.from_arrays([batch.column(0), pa.array([codec.encode(t or "") for t in batch.column(1).to_pylist()], pa.list_(pa.int32()))], names=["doc_id", "ids"])

    return docs.select(F.col("doc_id").cast("long").alias("doc_id"), F.col("text").cast("string").alias("text")).mapInArrow(run, "doc_id long, ids array<int>")


def decode(spark: SparkSession, encoded: DataFrame, path: str) -> DataFrame:
    """(doc_id, bytes) for each row of ``encoded`` (doc_id, ids); null ids give no bytes."""
    shared = _shared(spark, path)

    def run(batches):
        codec = _codec(shared, path, "")
        for batch in pieces(batches, 500):
            yield pa.RecordBatch.from_arrays([batch.column(0), pa.array([codec.decode(x or ()) for x in batch.column(1).to_pylist()], pa.binary())], names=["doc_id", "bytes"])

    return encoded.select("doc_id", "ids").mapInArrow(run, "doc_id long, bytes binary")


def digests(spark: SparkSession, docs: DataFrame, path: str, pattern: str) -> DataFrame:
    """(doc_id, n_tokens, ids_sha256, decoded_sha256): each text encoded and decoded again in one pass."""
    shared = _shared(spark, path)

    def run(batches):
        codec = _codec(shared, path, pattern)
        for batch in pieces(batches, 3000):
            found = codec.digests(batch.column(1))
            n, ids, back = zip(*found, strict=True) if found else ((), (), ())
            yield pa.RecordBatch.from_arrays([batch.column(0), pa.array(n, pa.int64()), pa.array(ids, pa.string()), pa.array(back, pa.string())], names=["doc_id", "n_tokens", "ids_sha256", "decoded_sha256"])

    return docs.select(F.col("doc_id").cast("long").alias("doc_id"), F.col("text").cast("string").alias("text")).mapInArrow(run, "doc_id long, n_tokens long, ids_sha256 string, decoded_sha256 string")
