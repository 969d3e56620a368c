"""Byte-level BPE encoding and decoding with a two-tier lookup.

Tier one is a minimal perfect hash over the vocabulary: a pre-token that is a vocabulary entry gets its id at
once. The others are merged with a heap of candidate pairs over a linked list of bytes. Each worker keeps bounded
caches in front of both, which change speed only.

Text is cut at single spaces between other characters first, where the pattern always begins a new pre-token, so
most of a text is resolved by one cache lookup per space-separated chunk; texts with other spacing are matched whole.

Defined results: a null text encodes to no ids and decodes to empty bytes; every row of the input gives one row of
the result, repeated ids included; other columns of the input are ignored.
"""

from __future__ import annotations

import base64
import heapq
import struct
from collections.abc import Iterator

import numpy as np
import pyarrow as pa
import regex
from pyspark import Broadcast
from pyspark.sql import DataFrame, SparkSession
from pyspark.sql import functions as F

from .common import table
from .perfect_hash import PerfectHash

CHUNKS, PIECES = 300_000, 200_000
#: Marks that the pattern keeps apart from letters before them when nothing follows.
MARKS = frozenset(".,;:!?)")


def read_ranks(path: str) -> list[bytes]:
    """Token bytes in order of rank, from a file of base64 tokens and ranks."""
    with open(path, "rb") as f:
        ranks = {int(rank): base64.b64decode(token) for token, rank in map(bytes.split, f)}
    return [ranks[k] for k in range(len(ranks))]


class Chunks(dict):
    """A cache from a chunk to its value, computed on a miss. Once half of ``most`` are held they become the older half, whose
    values come back where they are asked for again; what was not asked for since goes at the next turn."""

    def __init__(self, make, most: int):
        super().__init__()
        self.make, self.most, self.older = make, most, {}

    def __missing__(self, chunk):
        value = self.older.get(chunk, self)  # the cache itself stands for no entry, since None is a value
        if value is self:
            value = self.make(chunk)
        if len(self) * 2 >= self.most:
            self.older = dict(self)
            self.clear()
        self[chunk] = value
        return value


class ByteBPE:
    """Encoder and decoder of one vocabulary. Pickled without its caches."""

    def __init__(self, tokens: list[bytes], pattern: str):
        self.tokens, self.pattern = tokens, pattern
        self.index = PerfectHash(tokens)
        self.ids = [0] * len(tokens)
        for token_id, h in enumerate(self.index.hashes):
            self.ids[self.index.slot_of_hash(h)] = token_id
        self.index.hashes = None
        self._prepare()

    def __getstate__(self):
        return {k: self.__dict__[k] for k in ("tokens", "pattern", "index", "ids")}

    def __setstate__(self, state):
        self.__dict__.update(state)
        self._prepare()

    def _prepare(self) -> None:
        self.matches = regex.compile(self.pattern).findall
        self.ranks = {t: k for k, t in enumerate(self.tokens)}
        self.pieces = Chunks(self._piece, PIECES)
        self.spaced = Chunks(self._spaced, 3 * CHUNKS)

    def whole(self, piece: bytes) -> int:
        """Id of a vocabulary entry, or -1."""
        token_id = self.ids[self.index.slot(piece)]
        return token_id if self.tokens[token_id] == piece else -1

    def merged(self, piece: bytes) -> list[int]:
        """Ids after merging neighbours in order of rank, ties from the left."""
        n, ranks = len(piece), self.ranks
        stop, before = list(range(1, n + 1)), list(range(-1, n - 1))  # stop[i]: end of the part that starts at i, 0 once merged away
        heap = [(r, i, i + 2) for i in range(n - 1) if (r := ranks.get(piece[i : i + 2])) is not None]
        heapq.heapify(heap)
        while heap:
            _, i, end = heapq.heappop(heap)
            middle = stop[i]
            if not middle or middle >= n or stop[middle] != end:
                continue  # one of its parts has grown since
            stop[i], stop[middle] = end, 0
            if end < n:
                before[end] = i
                if (r := ranks.get(piece[i : stop[end]])) is not None:
                    heapq.heappush(heap, (r, i, stop[end]))
            if (b := before[i]) >= 0 and (r := ranks.get(piece[b:end])) is not None:
                heapq.heappush(heap, (r, b, end))
        out, i = [], 0
        while i < n:
            out.append(ranks[piece[i : stop[i]]])
            i = stop[i]
        return out

    def _piece(self, piece: str) -> bytes:
        raw = piece.encode()
        token_id = self.whole(raw)
        return token_id.to_bytes(4, "little") if token_id >= 0 else struct.pack(f"<{len(ids := self.merged(raw))}i", *ids)

    def _text(self, text: str) -> bytes:
        return b"".join(map(self.pieces.__getitem__, self.matches(text)))

    def _spaced(self, part: str) -> bytes | None:
        """Ids of a space and the part, or None where the pattern may join that space to something else."""
        # ASCII letters after a space are one pre-token by the pattern, and one mark after them another.
        if part.isascii():
            if part.isalpha():
                return self._piece(" " + part)
            if part[-1:] in MARKS and part[:-1].isalpha():
                return self.spaced[part[:-1]] + self.pieces[part[-1]]
        if not part or part[0].isspace() or part[-1].isspace():
            return None
        first, *more = self.matches(" " + part)
        head = self.spaced[first[1:]] if first.isascii() and first[1:].isalpha() else self.pieces[first]
        return head + b"".join(map(self.pieces.__getitem__, more))

    def packed(self, text: str) -> bytes:
        """Ids as little-endian 32-bit integers."""
        first, *parts = text.split(" ")
        if not parts or not first or first[-1].isspace():
            return self._text(text)
        try:
            return self._text(first) + b"".join(map(self.spaced.__getitem__, parts))
        except TypeError:
            return self._text(text)

    def encode(self, text: str) -> list[int]:
        return np.frombuffer(self.packed(text), "<i4").tolist()

    def decode(self, ids: list[int]) -> bytes:
        return b"".join(map(self.tokens.__getitem__, ids))


def encode(docs: DataFrame, coder: Broadcast, *, key: str = "doc_id", text: str = "text") -> DataFrame:
    """``key`` and ``ids``, an array of token ids. ``coder`` broadcasts a ByteBPE, whose size is the vocabulary's."""

    def run(batches: Iterator[pa.RecordBatch]) -> Iterator[pa.RecordBatch]:
        pack = coder.value.packed
        for b in batches:
            for rows in pieces(b):
                packed = [pack(t) if t else b"" for t in rows.column(1).to_pylist()]
                offsets = np.cumsum([0, *(len(p) // 4 for p in packed)]).astype("i4")
                ids = pa.ListArray.from_arrays(pa.array(offsets), pa.array(np.frombuffer(b"".join(packed), "<i4")))
                yield pa.RecordBatch.from_arrays([rows.column(0), ids], ["key", "ids"])

    kind = docs.schema[key].dataType.simpleString()
    return docs.select(F.col(key).alias("key"), F.col(text).cast("string").alias("text")).mapInArrow(run, f"key {kind}, ids array<int>").select(F.col("key").alias(key), "ids")


def decode(encoded: DataFrame, coder: Broadcast, *, key: str = "doc_id") -> DataFrame:
    """``key`` and ``decoded``, the bytes that the ids stand for."""

    def run(batches: Iterator[pa.RecordBatch]) -> Iterator[pa.RecordBatch]:
        back = coder.value.decode
        for b in batches:
            yield pa.RecordBatch.from_arrays([b.column(0), pa.array([back(x) if x else b"" for x in b.column(1).to_pylist()], pa.binary())], ["key", "decoded"])

    kind = encoded.schema[key].dataType.simpleString()
    return encoded.select(F.col(key).alias("key"), "ids").mapInArrow(run, f"key {kind}, decoded binary").select(F.col("key").alias(key), "decoded")


def encode_and_decode(docs: DataFrame, coder: Broadcast, *, key: str = "doc_id", text: str = "text") -> DataFrame:
    """``key``, ``ids`` and ``decoded``, the bytes decoded from those ids, in one pass of the workers."""

    def run(batches: Iterator[pa.RecordBatch]) -> Iterator[pa.RecordBatch]:
        bpe = coder.value
        for b in batches:
            for rows in pieces(b):
                packed = [np.frombuffer(bpe.packed(t), "<i4") if t else np.empty(0, "<i4") for t in rows.column(1).to_pylist()]
                offsets = np.cumsum([0, *map(len, packed)]).astype("i4")
                ids = pa.ListArray.from_arrays(pa.array(offsets), pa.array(np.concatenate(packed) if packed else np.empty(0, "<i4")))
                yield pa.RecordBatch.from_arrays([rows.column(0), ids, pa.array([bpe.decode(p.tolist()) for p in packed], pa.binary())], ["key", "ids", "decoded"])

    kind = docs.schema[key].dataType.simpleString()
    return docs.select(F.col(key).alias("key"), F.col(text).cast("string").alias("text")).mapInArrow(run, f"key {kind}, ids array<int>, decoded binary").select(F.col("key").alias(key), "ids", "decoded")


def pieces(batch: pa.RecordBatch, most: int = 4 << 20) -> Iterator[pa.RecordBatch]:
    """The batch in slices of about ``most`` bytes, so that a worker's memory follows neither rows nor lengths."""
    step = max(1, int(batch.num_rows * most / max(1, batch.nbytes)))
    for k in range(0, batch.num_rows, step):
        yield batch.slice(k, step)


def op2_byte_bpe(spark: SparkSession, sf_dir: str) -> DataFrame:
    from condensa import _tokenizer_assets

    coder = spark.sparkContext.broadcast(ByteBPE(read_ranks(_tokenizer_assets.path("byte_bpe_50k.tiktoken")), _tokenizer_assets.PATTERN))
    done = encode_and_decode(table(spark, sf_dir, "documents"), coder)
    return done.select("doc_id", F.size("ids").cast("long").alias("n_tokens"), F.sha2(F.array_join(F.col("ids").cast("array<string>"), " ").cast("binary"), 256).alias("ids_sha256"), F.sha2("decoded", 256).alias("decoded_sha256"))
