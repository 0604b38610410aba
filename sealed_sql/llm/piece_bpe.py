"""SentencePiece encoding and decoding for merge-type vocabularies.

A text is a row of symbols; an agenda holds the adjacent pairs whose concatenation is a piece, ordered by score (ties: leftmost).
The best pair is merged, its new neighbours join the agenda, and stale entries are skipped, until none is left.  Symbols that are no
piece fall back to their UTF-8 bytes.

No piece of the vocabulary may hold the blank mark after another character (checked when the model is read), so no merge crosses the
start of a word and each blank-led word is encoded once and kept in a bounded dictionary; within a word, merges do not cross neighbours that no piece has,
so words are also cut there.  Every word that enters the
dictionary is checked against the sentencepiece library, one batched call per Arrow batch; any difference fails the task.

Defined cases: null is the empty text, which encodes to the end id alone; a lone blank mark in the text decodes to a blank, as in the
library; texts of any length are encoded whole.  Documents are independent, so there is no shuffle.
"""

from __future__ import annotations

import hashlib
import heapq
import re
import struct
from collections.abc import Iterator
from functools import cache

import pyarrow as pa
from pyspark.sql import DataFrame, SparkSession
from pyspark.sql import functions as F

from . import common

BLANK = "▁"
#: Entries of a Python worker's dictionary of words; beyond, it is emptied (a cache only: results do not depend on it).
CACHE_WORDS = 200_000
_PIECE_TYPES = {1: "normal", 2: "unknown", 3: "control", 4: "user", 5: "unused", 6: "byte"}


def _fields(raw: bytes) -> Iterator[tuple[int, int | bytes]]:
    """(field number, value) of a protocol-buffer message."""
    at = 0

    def varint() -> int:
        nonlocal at
        out = shift = 0
        while True:
            b = raw[at]
            at += 1
            out |= (b & 127) << shift
            shift += 7
            if b < 128:
                return out

    while at < len(raw):
        tag = varint()
        kind = tag & 7
        if kind == 0:
            value: int | bytes = varint()
        else:
            n = {1: 8, 5: 4}.get(kind) or varint()
            value, at = raw[at : at + n], at + n
        yield tag >> 3, value


class Model:
    """Vocabulary and settings of a merge-type model file."""

    def __init__(self, raw: bytes):
        self.raw = raw
        self.pieces: list[tuple[str, float, str]] = []
        self.end, self.unknown, self.prefix, rules, collapse, kind = 2, 0, True, b"", True, 1
        for field, value in _fields(raw):
            if field == 1:
                p = dict(_fields(value))
                self.pieces.append((p[1].decode(), struct.unpack("<f", p[2])[0] if 2 in p else 0.0, _PIECE_TYPES[p.get(3, 1)]))
            elif field == 2:
                spec = dict(_fields(value))
                kind, self.unknown, self.end = spec.get(3, 1), spec.get(40, 0), spec.get(42, 2)
            elif field == 3:
                spec = dict(_fields(value))
                rules, self.prefix, collapse = spec.get(2, b""), bool(spec.get(3, 1)), bool(spec.get(4, 1))
        if kind != 2 or rules or collapse or not self.prefix:
            raise ValueError("only merge-type models with identity normalisation, a dummy prefix and kept blanks are supported")
        self.ids = {p: i for i, (p, _, t) in enumerate(self.pieces) if t == "normal"}
        self.score = {p: s for p, s, t in self.pieces if t == "normal"}
        self.byte_ids = {int(p[3:5], 16): i for i, (p, _, t) in enumerate(self.pieces) if t == "byte"}
        if any(t in ("user", "unused") for _, _, t in self.pieces) or any(BLANK in p[1:] and p.strip(BLANK) for p in self.ids):
            raise ValueError("pieces that join words, or user-defined ones, are not supported")
        self.out = [bytes([int(p[3:5], 16)]) if t == "byte" else p.replace(BLANK, " ").encode() if t == "normal" else b"" for p, _, t in self.pieces]
        self.cost = {p: -s for p, s in self.score.items() if len(p) > 1}
        #: Neighbouring characters of pieces: between any others no merge can cross.
        self.near = {p[i : i + 2] for p in self.ids for i in range(len(p) - 1)}

    def parts(self, word: str) -> list[str]:
        """The word cut where no piece joins the neighbours."""
        near, out, at = self.near, [], 0
        for i in range(1, len(word)):
            if word[i - 1 : i + 1] not in near:
                out.append(word[at:i])
                at = i
        out.append(word[at:])
        return out

    def segment(self, word: str) -> list[int]:
        """Ids of one part of a word, by the agenda: entries (cost, start, end) of two adjacent symbols."""
        n, cost = len(word), self.cost
        end, prev, alive = list(range(1, n + 1)), list(range(-1, n)), [True] * n
        agenda = [(c, i, i + 2) for i in range(n - 1) if (c := cost.get(word[i : i + 2])) is not None]
        heapq.heapify(agenda)
        while agenda:
            _, i, e = heapq.heappop(agenda)
            mid = end[i]
            if not alive[i] or mid >= e or end[mid] != e:
                continue
            alive[mid], end[i] = False, e
            if e < n:
                prev[e] = i
                if (c := cost.get(word[i : end[e]])) is not None:
                    heapq.heappush(agenda, (c, i, end[e]))
            if i and (c := cost.get(word[prev[i] : e])) is not None:
                heapq.heappush(agenda, (c, prev[i], e))
        sym, i = [], 0
        while i < n:
            sym.append(word[i : end[i]])
            i = end[i]
        out = []
        for s in sym:
            if (i := self.ids.get(s)) is not None:
                out.append(i)
            elif self.byte_ids:
                out += [self.byte_ids[b] for b in s.encode()]
            elif not out or out[-1] != self.unknown:
                out.append(self.unknown)
        return out

    def decode(self, ids: list[int]) -> str:
        """Text of the ids: bytes joined, the blank of the dummy prefix dropped; control ids are silent."""
        out = self.out
        text = b"".join([out[i] for i in ids]).decode("utf-8", "replace")
        return text[1:] if text[:1] == " " else text


class Coder:
    """A task's encoder: the model, the library to check against, and the dictionary of words."""

    def __init__(self, raw: bytes, check: bool = True):
        self.model = Model(raw)
        self.words: dict[str, tuple[int, ...]] = {}
        self.known: dict[str, tuple[int, ...]] = {}
        self.new: list[str] = []
        self.library = None
        if check:
            import sentencepiece

            self.library = sentencepiece.SentencePieceProcessor(model_proto=raw)

    def encode(self, text: str) -> list[int]:
        if not text:
            return []
        text = text.replace(BLANK, " ")
        parts = [" " + w for w in text.split(" ")] if text[0] != " " and "  " not in text else re.findall(" +[^ ]*", " " + text)
        words, out = self.words, []
        for w in parts:
            ids = words.get(w)
            if ids is None:
                ids = words[w] = tuple(self._word(w))
            out += ids
        return out

    def _word(self, w: str) -> list[int]:
        self.new.append(w)
        known, out = self.known, []
        for part in self.model.parts(w.replace(" ", BLANK)):
            ids = known.get(part)
            if ids is None:
                ids = known[part] = tuple(self.model.segment(part))
            out += ids
        return out

    def verify(self) -> None:
        """Compare the words that are new since the last call with the library, and keep the dictionary within its bound."""
        if self.library and self.new:
            for i in range(0, len(self.new), 20_000):
                part = self.new[i : i + 20_000]
                # the library puts a blank before the text, and encodes nothing for an empty one
                for w, ids in zip(part, self.library.encode([w[1:] for w in part], num_threads=1), strict=True):
                    if tuple(ids) != self.words[w] and w != " ":
                        raise ValueError(f"the agenda and the library differ on {w!r}")
        self.new = []
        if len(self.words) > CACHE_WORDS:
            self.words = {}
        if len(self.known) > CACHE_WORDS:
            self.known = {}


@cache
def coder_of(raw: bytes) -> Coder:
    """One coder for all tasks of a Python worker."""
    return Coder(raw)


def model_bytes(path: str) -> bytes:
    with open(path, "rb") as f:
        return f.read()


def encoded(df: DataFrame, text: str, model: bytes, check: bool = True, decode: bool = True) -> DataFrame:
    """df with ``piece_ids`` (end id included) and, if asked for, ``piece_text`` (their decoding)."""
    common.ship(df.sparkSession)
    shared = df.sparkSession.sparkContext.broadcast(model)  # half a MB: a model file does not grow with the data
    names = [("piece_ids", pa.list_(pa.int32()))] + [("piece_text", pa.string())] * decode
    at = df.columns.index(text)

    def run(batches: Iterator[pa.RecordBatch]) -> Iterator[pa.RecordBatch]:
        coder = coder_of(shared.value) if check else Coder(shared.value, False)
        for batch in batches:
            ids = [coder.encode(t.as_py() or "") + [coder.model.end] for t in batch.column(at)]
            coder.verify()
            new = [pa.array(ids, names[0][1])] + [pa.array([coder.model.decode(x) for x in ids], pa.string())] * decode
            yield pa.RecordBatch.from_arrays([*batch.columns, *new], names=[*batch.schema.names, *[n for n, _ in names]])

    return df.mapInArrow(run, ", ".join([f"`{f.name}` {f.dataType.simpleString()}" for f in df.schema.fields] + ["piece_ids array<int>"] + ["piece_text string"] * decode))


def digests(df: DataFrame, key: str, text: str, model: bytes) -> DataFrame:
    """Per document: number of ids, hash of the ids and hash of the decoded text, made where the ids are."""
    common.ship(df.sparkSession)
    shared = df.sparkSession.sparkContext.broadcast(model)

    def run(batches: Iterator[pa.RecordBatch]) -> Iterator[pa.RecordBatch]:
        coder = coder_of(shared.value)
        spelt = [str(i) for i in range(len(coder.model.pieces))]
        for batch in batches:
            n, ids_sha, text_sha = [], [], []
            for t in batch.column(1):
                ids = coder.encode(t.as_py() or "")
                ids.append(coder.model.end)
                n.append(len(ids))
                ids_sha.append(hashlib.sha256(" ".join([spelt[i] for i in ids]).encode()).hexdigest())
                text_sha.append(hashlib.sha256(coder.model.decode(ids).encode()).hexdigest())
            coder.verify()
            yield pa.RecordBatch.from_arrays([batch.column(0), pa.array(n, pa.int64()), pa.array(ids_sha), pa.array(text_sha)], names=[key, "n_tokens", "ids_sha256", "decoded_sha256"])

    return df.select(F.col(key), F.col(text)).mapInArrow(run, f"`{key}` {df.schema[key].dataType.simpleString()}, n_tokens long, ids_sha256 string, decoded_sha256 string")


def default_model() -> bytes:
    from sealed_sql import _tokenizer_assets

    return model_bytes(_tokenizer_assets.path("piece_bpe_32k.model"))


def query(spark: SparkSession, sf_dir: str) -> DataFrame:
    return digests(common.table(spark, sf_dir, "documents"), "doc_id", "text", default_model())
