"""Cross-entropy difference: two bigram models over the corpus' own vocabulary score every text.

The counts are of words and of pairs of neighbours themselves, by 64-bit names. A task turns a slice of texts into one row: the
slice's vocabulary and its texts as numbers of it. The distinct names of a slice, with their counts, are dealt by name to
buckets, whose number grows with the corpus; a bucket adds them up over all slices and answers each slice with the sums of
its names, in which it is then scored. A name that every text has is one entry a slice. A text's loss under a model is the mean of
-log2 p(word | word before), interpolated with the unigram; the score is the target's loss minus the background's
(lower: more like the target). The text's own counts are taken out of the models that have seen it.

Defined results: a text without words (null, empty) has 0 tokens and losses and score 0; without target texts the
target model is uniform; repeated rows count and are scored as separate texts.
"""

from __future__ import annotations

import re
from collections.abc import Iterator
from itertools import count

import numpy as np
import pyarrow as pa
import xxhash
from pyspark import TaskContext
from pyspark.sql import DataFrame, SparkSession
from pyspark.sql import functions as F

from .bpe import Chunks, pieces
from .common import table, written

TOKEN = re.compile(r"\w+")
BACKOFF, ADD = 0.4, 0.1
#: Kinds of names, in their two lowest bits: a word, a word as the one before, a pair. The name before a text's first word.
WORD, BEFORE, PAIR = 0, 1, 2
START = np.uint64(0x5851F42D4C957F2D)
#: Bits of a bucket's number at the least; more where there would be more than so many slices to a bucket.
BUCKET_BITS, SLICES_A_BUCKET = 10, 4
SLICE = "slice bigint, ids array<{}>, sizes binary, words binary, tokens binary"
DEALT = "bucket int, slice bigint, names binary, background binary, target binary"
SUMS = "bucket int, slice bigint, background binary, target binary, vocabulary bigint, n_background bigint, n_target bigint"


def packed(x: np.ndarray) -> bytes:
    """64-bit integers by planes of bytes, compressed."""
    return len(x).to_bytes(4, "little") + pa.compress(np.ascontiguousarray(x.astype("<u8").view(np.uint8).reshape(-1, 8).T).tobytes(), "zstd", asbytes=True)


def unpacked(raw: bytes) -> np.ndarray:
    n = int.from_bytes(raw[:4], "little")
    planes = np.frombuffer(pa.decompress(raw[4:], 8 * n, "zstd", asbytes=True), np.uint8).reshape(8, n) if n else np.empty((8, 0), np.uint8)
    return np.ascontiguousarray(planes.T).view("<u8").reshape(-1)


def slices(docs: DataFrame) -> DataFrame:
    """One row for each slice of the texts of ``docs`` (doc_id, text)."""

    def run(batches: Iterator[pa.RecordBatch]) -> Iterator[pa.RecordBatch]:
        of, number = Chunks(xxhash.xxh64_intdigest, 500_000), count(TaskContext.get().partitionId() << 32)
        for b in batches:
            for rows in pieces(b):
                found = [TOKEN.findall(t.lower()) if t else [] for t in rows.column(1).to_pylist()]
                sizes = np.array([len(x) for x in found], np.int64)
                names = np.fromiter((of[w] for x in found for w in x), np.uint64, int(sizes.sum()))
                words, at, n = np.unique(names, return_inverse=True, return_counts=True)
                often = np.argsort(-n, kind="stable")  # small numbers for frequent words
                rank = np.empty(len(words), np.int64)
                rank[often] = np.arange(len(words))
                ids = pa.ListArray.from_arrays(pa.array([0, rows.num_rows], pa.int32()), rows.column(0))
                yield pa.RecordBatch.from_arrays([pa.array([next(number)], pa.int64()), ids, *(pa.array([packed(x)], pa.binary()) for x in (sizes, words[often], rank[at]))], ["slice", "ids", "sizes", "words", "tokens"])

    kind = docs.schema["doc_id"].dataType.simpleString()
    return docs.select("doc_id", F.col("text").cast("string").alias("text")).mapInArrow(run, SLICE.format(kind))


class Slice:
    """A slice's texts: of each token its text (``doc``) and the places in the sorted ``names`` of its word, the word before and their pair."""

    def __init__(self, sizes: bytes, words: bytes, tokens: bytes):
        self.sizes, words, at = unpacked(sizes).astype(np.int64), unpacked(words), unpacked(tokens).astype(np.int64)
        self.doc = np.repeat(np.arange(len(self.sizes)), self.sizes)
        words = np.append(words, START)
        before = np.append(0, at[:-1]) if len(at) else at
        before[np.flatnonzero(np.diff(self.doc, prepend=-1))] = len(words) - 1
        code, pair = np.unique(before * len(words) + at, return_inverse=True)
        mixed = (words[code // len(words)] * np.uint64(0x9E3779B97F4A7C15) + words[code % len(words)]) * np.uint64(0xD6E8FEB86659FD93)
        mixed ^= mixed >> np.uint64(31)
        named = np.concatenate([(x & ~np.uint64(3)) | np.uint64(k) for x, k in ((words, WORD), (words, BEFORE), (mixed * np.uint64(0xBF58476D1CE4E5B9), PAIR))])
        self.names, place = np.unique(named, return_inverse=True)
        self.at = [place[at], place[before + len(words)], place[pair + 2 * len(words)]]

    def counts(self, seen: np.ndarray) -> np.ndarray:
        """Of each name, over the texts marked ``seen``."""
        used = seen[self.doc]
        return np.bincount(np.concatenate([x[used] for x in self.at]), minlength=len(self.names))

    def losses(self, sums: np.ndarray, seen: np.ndarray, total: int, vocabulary: int) -> np.ndarray:
        """Bits a word of each text under the model with ``sums`` of the names; texts ``seen`` by it are left out of it."""
        mine, left = seen[self.doc], []
        for x in self.at:
            _, where, own = np.unique(self.doc * len(self.names) + x, return_inverse=True, return_counts=True)
            left.append(sums[x] - mine * own[where])
        word, base, joint = left
        word = (word + ADD) / ((total - seen * self.sizes)[self.doc] + ADD * vocabulary)
        bits = -np.log2(np.where(base > 0, (1 - BACKOFF) * joint / np.maximum(base, 1) + BACKOFF * word, word))
        return np.bincount(self.doc, bits, len(self.sizes)) / np.maximum(self.sizes, 1)


def _seen(n: int, places) -> np.ndarray:
    out = np.zeros(n, bool)
    out[np.array(places or [], np.int64)] = True
    return out


def _dealt(marked: DataFrame, bits: int) -> DataFrame:
    """The names of each slice with their counts over all texts and over those of the target, by bucket."""

    def run(batches: Iterator[pa.RecordBatch]) -> Iterator[pa.RecordBatch]:
        for b in batches:
            for number, sizes, words, tokens, places in zip(*(c.to_pylist() for c in b.columns)):
                s = Slice(sizes, words, tokens)
                n = [s.counts(np.ones(len(s.sizes), bool)), s.counts(_seen(len(s.sizes), places))]
                bucket = (s.names >> np.uint64(64 - bits)).astype(np.int64)
                cuts = np.concatenate([[0], np.flatnonzero(np.diff(bucket)) + 1, [len(bucket)]]).tolist()
                spans = list(zip(cuts, cuts[1:]))
                # Names are sorted: their differences pack into fewer bytes.
                cols = [[packed(np.diff(s.names[i:j], prepend=np.uint64(0))) for i, j in spans], *([packed(x[i:j]) for i, j in spans] for x in n)]
                yield pa.RecordBatch.from_arrays([pa.array(bucket[cuts[:-1]].astype(np.int32)), pa.array([number] * len(spans), pa.int64()), *(pa.array(c, pa.binary()) for c in cols)], [c.split()[0] for c in DEALT.split(", ")])

    return marked.select("slice", "sizes", "words", "tokens", "places").mapInArrow(run, DEALT)


def _grouped(batches: Iterator[pa.RecordBatch]) -> Iterator[list[tuple]]:
    """Rows in lists of equal first column, by which they come sorted."""
    held: list[tuple] = []
    for b in batches:
        for row in zip(*(c if i == 1 else c.to_pylist() for i, c in enumerate(b.columns))):
            if held and held[0][0] != row[0]:
                yield held
                held = []
            held.append(row)
    if held:
        yield held


def _summed(batches: Iterator[pa.RecordBatch]) -> Iterator[pa.RecordBatch]:
    """For each slice of a bucket the sums of its names, and with the bucket's first row its number of words and their sums."""
    for rows in _grouped(batches):
        parts = [np.cumsum(unpacked(r[2]), dtype=np.uint64) for r in rows]
        names, where = np.unique(np.concatenate(parts), return_inverse=True)
        sums = [np.bincount(where, np.concatenate([unpacked(r[k]) for r in rows]), len(names)).astype(np.int64) for k in (3, 4)]
        words = ((names & np.uint64(3)) == WORD) & (sums[0] > 0)
        cuts = np.cumsum([0, *map(len, parts)]).tolist()
        none = [None] * (len(rows) - 1)
        cols = [[r[0] for r in rows], [r[1].as_py() for r in rows], *([packed(x[where[i:j]]) for i, j in zip(cuts, cuts[1:])] for x in sums)]
        cols += [[int(words.sum()), *none], *([int(x[words].sum()), *none] for x in sums)]
        types = (pa.int32(), pa.int64(), pa.binary(), pa.binary(), pa.int64(), pa.int64(), pa.int64())
        yield pa.RecordBatch.from_arrays([pa.array(c, t) for c, t in zip(cols, types)], [c.split()[0] for c in SUMS.split(", ")])


def score_documents(docs: DataFrame, target_ids: DataFrame) -> DataFrame:
    """``doc_id``, ``n_tokens``, ``target_loss``, ``background_loss`` and ``score`` of every row of ``docs`` (doc_id, text): the
    background counts them all, the target those whose doc_id is in ``target_ids``. Only three sums come to the driver."""
    cut = written(slices(docs), "slices")
    bits = max(BUCKET_BITS, (cut.count() // SLICES_A_BUCKET).bit_length())
    each = cut.select("slice", F.posexplode("ids").alias("place", "doc_id"))
    places = each.join(target_ids.select("doc_id").distinct().hint("merge"), "doc_id", "left_semi").groupBy("slice").agg(F.collect_list("place").alias("places"))
    places = written(places, "places")
    sums = written(_dealt(cut.join(places, "slice", "left"), bits).repartition("bucket").sortWithinPartitions("bucket").mapInArrow(_summed, SUMS), "sums")
    vocabulary, *totals = (int(x or 0) for x in sums.agg(F.sum("vocabulary"), F.sum("n_background"), F.sum("n_target")).first())

    def run(batches: Iterator[pa.RecordBatch]) -> Iterator[pa.RecordBatch]:
        for (_, ids, _, sizes, words, tokens, *_), *rows in _grouped(batches):
            s, places = Slice(sizes, words, tokens), rows.pop(0)[6] if rows[0][2] < 0 else None
            every, seen = np.ones(len(s.sizes), bool), _seen(len(s.sizes), places)
            b, t = (s.losses(np.concatenate([unpacked(r[k]) for r in rows]).astype(np.int64), own, total, max(vocabulary, 1)) for k, own, total in ((7, every, totals[0]), (8, seen, totals[1])))
            yield pa.RecordBatch.from_arrays([ids.values, *map(pa.array, (s.sizes, t, b, t - b))], ["doc_id", "n_tokens", "target_loss", "background_loss", "score"])

    kind = docs.schema["doc_id"].dataType.simpleString()
    every = cut.select("slice", "ids", F.lit(-2).alias("bucket"), "sizes", "words", "tokens")
    for part in (places.select("slice", F.lit(-1).alias("bucket"), "places"), sums.select("slice", "bucket", "background", "target")):
        every = every.unionByName(part, allowMissingColumns=True)
    return every.repartition("slice").sortWithinPartitions("slice", "bucket").mapInArrow(run, f"doc_id {kind}, n_tokens bigint, target_loss double, background_loss double, score double")


def op9_lm_scoring(spark: SparkSession, sf_dir: str) -> DataFrame:
    """Target: the documents marked as of good quality and not toxic."""
    good = table(spark, sf_dir, "labels").where("quality = 1 and coalesce(toxic, 0) = 0")
    return score_documents(table(spark, sf_dir, "documents"), good)
