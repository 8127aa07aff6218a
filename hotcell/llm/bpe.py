"""Operator 1: byte-level BPE through a sentencepiece model that is serialised straight from a rank file.

Each byte becomes one private symbol, each vocabulary entry the string of its symbols with the negative rank as its
score, so that the merge order of sentencepiece is the rank order. Pre-tokens come from the public split pattern; a
pre-token that is itself an entry is that entry. Decoding maps ids back to bytes.

Nulls: a null text counts as empty. Empty texts give no ids and the digest of the empty string. Repeated rows and
repeated or null ids give one result row each. Extra columns are ignored by ``encode`` unless named in ``keep``.
"""

from __future__ import annotations

import base64
import hashlib
import struct
from array import array
from collections.abc import Iterable, Iterator
from copy import copy
from itertools import chain, islice

import numpy as np
import pyarrow as pa
from pyspark.sql import DataFrame, SparkSession

from .common import arrow_mapped, blocks, table, texts_of

#: Symbol of byte 0; the 256 symbols are letters without white space.
SYMBOL_BASE = 0x100
#: Entries of a worker's pre-token memory; it is emptied when full.
MEMORY = 120_000
#: Characters above which a text is split into pre-tokens piece by piece.
LONG = 1 << 20

VOCABULARY = "byte_bpe_multi_50k.tiktoken"


def load_ranks(data: bytes) -> dict[bytes, int]:
    """Ranks of a tiktoken file's lines."""
    return {base64.b64decode(a): int(b) for a, b in (line.split() for line in data.splitlines() if line)}


def _varint(n: int) -> bytes:
    out = bytearray()
    while n > 127:
        out.append(n & 127 | 128)
        n >>= 7
    out.append(n)
    return bytes(out)


def _field(number: int, value: bytes | int | float) -> bytes:
    """A protobuf field: bytes are length-delimited, ints varints, floats 32 bit."""
    if isinstance(value, bytes):
        return _varint(number << 3 | 2) + _varint(len(value)) + value
    if isinstance(value, float):
        return _varint(number << 3 | 5) + struct.pack("<f", value)
    return _varint(number << 3) + _varint(value)


def symbols(raw: bytes) -> str:
    return "".join(chr(SYMBOL_BASE + b) for b in raw)


def serialise(ranks: dict[bytes, int]) -> bytes:
    """A sentencepiece ModelProto: piece 0 is unknown, piece r + 1 the entry of rank r. Ranks must be gapless."""
    ordered = sorted(ranks, key=ranks.__getitem__)
    if [ranks[x] for x in ordered] != list(range(len(ordered))):
        raise ValueError("ranks must run from 0 without gaps")
    pieces = [_field(1, _field(1, b"<unk>") + _field(2, 0.0) + _field(3, 2))]
    pieces += [_field(1, _field(1, symbols(x).encode()) + _field(2, float(-r)) + _field(3, 1)) for r, x in enumerate(ordered)]
    trainer = _field(3, 2) + _field(4, len(pieces)) + _field(40, 0) + b"".join(_varint(n << 3) + b"\xff" * 9 + b"\x01" for n in (41, 42, 43))
    normaliser = _field(1, b"identity") + _field(3, 0) + _field(4, 0) + _field(5, 0)
    return b"".join(pieces) + _field(2, trainer) + _field(3, normaliser)


class Codec:
    """Encodes and decodes with one vocabulary; built once in each Python worker."""

    def __init__(self, vocabulary: bytes, pattern: str):
        import regex
        import sentencepiece

        self.ranks = load_ranks(vocabulary)
        self.bytes_of = sorted(self.ranks, key=self.ranks.__getitem__)
        self.text_of = [str(i) for i in range(len(self.bytes_of))]
        self.model = sentencepiece.SentencePieceProcessor(model_proto=serialise(self.ranks))
        self.split = regex.compile(pattern)
        self.shift = {b: SYMBOL_BASE + b for b in range(256)}
        self.known: dict[str, tuple[int, ...]] = {}
        self.other: Codec | None = None

    def learn(self, pretokens: set[str]) -> None:
        """Puts the ids of unseen pre-tokens into the memory."""
        if len(self.known) + len(pretokens) > MEMORY:
            self.known.clear()
        rest = []
        for p in pretokens:
            raw = p.encode("utf-8", "surrogatepass")
            if (r := self.ranks.get(raw)) is not None:
                self.known[p] = (r,)
            else:
                rest.append((p, raw.decode("latin-1").translate(self.shift)))
        if rest:
            for (p, _), ids in zip(rest, self.model.encode([s for _, s in rest], num_threads=1), strict=True):
                self.known[p] = tuple(i - 1 for i in ids)

    def pieces(self, text: str) -> Iterator[list[str]]:
        if len(text) <= LONG:
            yield self.split.findall(text)
            return
        found = (m.group() for m in self.split.finditer(text))
        while part := list(islice(found, MEMORY // 2)):
            yield part

    def prepare(self, parts: list[list[str]]) -> None:
        """Learns what is new in the parts, in one call of the library."""
        seen = set().union(*parts)
        fresh = seen.difference(self.known)
        self.learn(fresh if len(self.known) + len(fresh) <= MEMORY else seen)

    def joined(self, part: list[str]) -> list[int]:
        return list(chain.from_iterable(map(self.known.__getitem__, part)))

    def encode(self, text: str) -> list[int]:
        out: list[int] = []
        for part in self.pieces(text):
            self.prepare([part])
            out += self.joined(part)
        return out

    def decode(self, ids: list[int]) -> bytes:
        return b"".join(map(self.bytes_of.__getitem__, ids))

    def digests(self, texts: list[str], ids: list[array] | None = None) -> list[tuple[int, str, str]]:
        """For each text: number of ids, digest of the comma-joined ids, digest of the decoded bytes.

        The ids themselves are added to ``ids`` if there is such a list.
        """
        whole = [self.split.findall(t) if len(t) <= LONG else None for t in texts]
        self.prepare([p for p in whole if p is not None])
        out = []
        for p, t in zip(whole, texts, strict=True):
            held = array("i")
            # a long text may empty the memory that the others count on, so it has one of its own
            out.append(self._digest([self.joined(p)], held) if p is not None else self.apart()._digest(self.apart()._long(t), held))
            if ids is not None:
                ids.append(held)
        return out

    def apart(self) -> Codec:
        """The same codec with a memory of its own."""
        if self.other is None:
            self.other = copy(self)
            self.other.known, self.other.other = {}, self.other
        return self.other

    def _long(self, text: str) -> Iterator[list[int]]:
        for part in self.pieces(text):
            self.prepare([part])
            yield self.joined(part)

    def _digest(self, parts: Iterable[list[int]], held: array) -> tuple[int, str, str]:
        n, listed, decoded = 0, hashlib.sha256(), hashlib.sha256()
        for ids in parts:
            if ids:
                listed.update((("," if n else "") + ",".join(map(self.text_of.__getitem__, ids))).encode())
                decoded.update(self.decode(ids))
                n += len(ids)
                held.extend(ids)
        return n, listed.hexdigest(), decoded.hexdigest()


_codecs: dict[tuple, Codec] = {}


def codec(vocabulary: bytes, pattern: str) -> Codec:
    key = (hashlib.sha256(vocabulary).digest(), pattern)
    if key not in _codecs:
        _codecs[key] = Codec(vocabulary, pattern)
    return _codecs[key]


def read_vocabulary(path: str) -> bytes:
    with open(path, "rb") as f:
        return f.read()


def encode(docs: DataFrame, vocabulary: bytes, pattern: str, keep: tuple[str, ...] = ("doc_id",), with_ids: bool = False) -> DataFrame:
    """One row per row of ``docs``: the kept columns, n_tokens, ids_sha256, decoded_sha256 and, on demand, the ids.

    The vocabulary (about 1 MB) is read on the driver and sent once to each executor, so no path needs to exist there.
    """
    spark = docs.sparkSession
    sent = spark.sparkContext.broadcast(vocabulary)
    kept = docs.select(*keep).schema
    fields = ", ".join([*(f"`{f.name}` {f.dataType.simpleString()}" for f in kept), "n_tokens long, ids_sha256 string, decoded_sha256 string", *(["ids array<int>"] * with_ids)])

    def run(batches: Iterator[pa.RecordBatch]) -> Iterator[pa.RecordBatch]:
        own = codec(sent.value, pattern)
        for b in blocks(batches):
            texts = texts_of(b)
            ids = [] if with_ids else None
            made = own.digests(texts, ids)
            columns = [b.column(i) for i in range(len(keep))] + [pa.array([m[0] for m in made], pa.int64()), pa.array([m[1] for m in made], pa.string()), pa.array([m[2] for m in made], pa.string())]
            names = [*keep, "n_tokens", "ids_sha256", "decoded_sha256"]
            if with_ids:
                columns.append(pa.ListArray.from_arrays(np.concatenate([[0], np.cumsum([len(i) for i in ids])]).astype(np.int32), np.concatenate([np.frombuffer(i, np.int32) for i in ids])))
                names.append("ids")
            yield pa.RecordBatch.from_arrays(columns, names)

    return arrow_mapped(docs.select(*keep, "text"), run, fields)


def decode(ids: DataFrame, vocabulary: bytes, pattern: str, keep: tuple[str, ...] = ("doc_id",)) -> DataFrame:
    """Inverse of ``encode(with_ids=True)``: the kept columns and the text of ``ids``; null ids give a null text."""
    sent = ids.sparkSession.sparkContext.broadcast(vocabulary)
    fields = ", ".join([*(f"`{f.name}` {f.dataType.simpleString()}" for f in ids.select(*keep).schema), "text string"])

    def run(batches: Iterator[pa.RecordBatch]) -> Iterator[pa.RecordBatch]:
        own = codec(sent.value, pattern)
        for b in batches:
            out = [None if x is None else own.decode(x).decode("utf-8", "replace") for x in b.column(len(keep)).to_pylist()]
            yield pa.RecordBatch.from_arrays([*(b.column(i) for i in range(len(keep))), pa.array(out, pa.string())], [*keep, "text"])

    return arrow_mapped(ids.select(*keep, "ids"), run, fields)


def op1_byte_bpe(spark: SparkSession, sf_dir: str) -> DataFrame:
    from hotcell import _tokenizer_assets as P

    return encode(table(spark, sf_dir, "documents"), read_vocabulary(P.path(VOCABULARY)), P.PATTERN)
