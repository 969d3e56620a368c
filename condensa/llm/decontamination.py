"""Benchmark decontamination by spaced seeds.

A seed is a fixed mask over neighbouring tokens; positions with 0 are ignored, so a hit survives substitutions there.
Test windows are hashed under every mask; each training text is hashed the same way, hits are joined with the test
windows, and around each hit the aligned tokens are compared: an overlap counts if some window of ``WINDOW`` aligned
tokens (the whole item, if shorter) agrees in at least ``AGREE`` of them. The masks are such that every window
with up to two substitutions has a hit; items shorter than a window have masks of their own length, which hit whatever
substitutions their length allows.

The test set is taken in blocks of bounded size: each block is broadcast and held against all texts, so a test set
of any size is covered, at one pass a block. No text is shuffled.

Defined results: null and empty texts, and items without tokens, have no overlaps; an item of one token is found in
every text that has it; equal items are found under each of their ids; repeated rows each give their own rows, a null id too.
"""

from __future__ import annotations

import re
from collections.abc import Iterator
from itertools import combinations
from math import ceil

import numpy as np
import pyarrow as pa
import xxhash
from pyspark.sql import DataFrame, SparkSession
from pyspark.sql import functions as F

from .bpe import Chunks, pieces
from .common import table, written

WINDOW, AGREE = 13, 0.8
#: The masks. 1: the token counts, 0: it is ignored.
MASKS = ("11010111", "111001101")
TOKEN = re.compile(r"[^\W_]+")
BLOCK_TOKENS = 2_000_000
RESULT = "key bigint, item_id bigint, n_tokens int, n_agree int, first_token int"


def masks_for(n: int) -> tuple[str, ...]:
    """The masks for an item of n tokens: the fixed ones for a whole window. A shorter item has as many classes of positions (by remainder)
    that its allowed substitutions, wherever they are, lie in the classes that some mask ignores."""
    if n >= WINDOW:
        return MASKS
    changed = n - ceil(AGREE * n)
    classes = {0: 1, 1: 3, 2: 4}[changed]
    return tuple("".join("0" if k % classes in ignored else "1" for k in range(n)) for ignored in combinations(range(classes), changed))


def tokens(text: str | None) -> list[str]:
    return TOKEN.findall(text.lower()) if text else []


def seed_hashes(hashes: np.ndarray, mask: str) -> np.ndarray:
    """One hash for each placement of the mask, over the tokens under its ones."""
    n = len(hashes) - len(mask) + 1
    if n <= 0:
        return np.empty(0, np.uint64)
    out = np.full(n, len(mask), np.uint64)
    for k, c in enumerate(mask):
        if c == "1":
            out = (out ^ hashes[k : k + n]) * np.uint64(0x9E3779B97F4A7C15)
            out ^= out >> np.uint64(29)
    return out


class TestSet:
    """One block of the test set: token hashes of its items, and their seed hashes sorted."""

    __test__ = False

    def __init__(self, items: list[tuple[int, str]]):
        by_tokens: dict[tuple[str, ...], list[int]] = {}
        for item_id, text in items:
            if t := tuple(tokens(text)):
                by_tokens.setdefault(t, []).append(item_id)
        self.ids = list(by_tokens.values())
        self.items = [np.array([xxhash.xxh64_intdigest(w) for w in t], np.uint64) for t in by_tokens]
        self.seeds = []
        by_mask: dict[str, list[int]] = {}
        for k, item in enumerate(self.items):
            for mask in masks_for(len(item)):
                by_mask.setdefault(mask, []).append(k)
        self.shortest = min(map(len, by_mask), default=1)
        for mask, own in by_mask.items():
            at = [(h, k, p) for k in own for p, h in enumerate(seed_hashes(self.items[k], mask).tolist())]
            at.sort()
            seeds = np.array([x[0] for x in at], np.uint64)
            sieve = np.zeros(1 << 20, bool)
            sieve[(seeds >> np.uint64(44)).astype(np.int64)] = True
            self.seeds.append((mask, seeds, np.array([x[1] for x in at], np.int64), np.array([x[2] for x in at], np.int64), sieve))

    def overlaps(self, hashes: np.ndarray) -> dict[int, tuple[int, int, int]]:
        """For each item with an overlap, by its number: (tokens compared, tokens that agree, first text token) of the best one."""
        diagonals: set[tuple[int, int]] = set()
        for mask, seeds, item, place, sieve in self.seeds:
            own = seed_hashes(hashes, mask)
            at = np.flatnonzero(sieve[(own >> np.uint64(44)).astype(np.int64)]) if len(own) and len(seeds) else ()
            if not len(at):
                continue
            lo, hi = np.searchsorted(seeds, own[at], "left"), np.searchsorted(seeds, own[at], "right")
            for p, a, b in zip(at.tolist(), lo.tolist(), hi.tolist()):
                for k in range(a, b):
                    diagonals.add((int(item[k]), p - int(place[k])))
        best: dict[int, tuple[int, int, int]] = {}
        for item, shift in sorted(diagonals):
            own = self.items[item]
            start, stop = max(0, -shift), min(len(own), len(hashes) - shift)
            same = (own[start:stop] == hashes[start + shift : stop + shift]).astype(np.int64)
            size = min(WINDOW, len(own))
            if len(same) < size:
                continue
            sums = np.convolve(same, np.ones(size, np.int64), "valid")
            if sums.max() >= AGREE * size:
                good = np.flatnonzero(sums >= AGREE * size)
                first, last = int(good[0]), int(good[-1]) + size
                best[item] = max(best.get(item, (0, 0, 0)), (last - first, int(same[first:last].sum()), first + start + shift), key=lambda x: (x[1], x[0], -x[2]))
        return best


def _blocks(tests: DataFrame) -> Iterator[list[tuple[int, str]]]:
    """The test set in bounded lists, read from the executors partition by partition."""
    block, size = [], 0
    for r in tests.select(F.col("item_id").cast("long"), F.col("text").cast("string")).where("text is not null").toLocalIterator():
        n = len(tokens(r[1]))
        if block and size + n > BLOCK_TOKENS:
            yield block
            block, size = [], 0
        block.append((r[0], r[1]))
        size += n
    if block:
        yield block


def overlaps(docs: DataFrame, tests: DataFrame, *, key: str = "doc_id", text: str = "text") -> DataFrame:
    """``key``, ``item_id``, ``n_tokens``, ``n_agree`` and ``first_token`` of the best overlap of each text with each item that it has one with."""
    spark, found = docs.sparkSession, None
    for block in _blocks(tests):
        held = spark.sparkContext.broadcast(TestSet(block))

        def run(batches: Iterator[pa.RecordBatch], held=held) -> Iterator[pa.RecordBatch]:
            against, of = held.value, Chunks(xxhash.xxh64_intdigest, 500_000)
            for b in batches:
                for rows in pieces(b):
                    out = []
                    for doc, t in zip(rows.column(0).to_pylist(), rows.column(1).to_pylist()):
                        words = tokens(t)
                        if len(words) < against.shortest:
                            continue
                        for item, (n, agree, first) in against.overlaps(np.fromiter(map(of.__getitem__, words), np.uint64, len(words))).items():
                            out += [(doc, item_id, n, agree, first) for item_id in against.ids[item]]
                    if out:
                        yield pa.RecordBatch.from_arrays([pa.array(c, t) for c, t in zip(zip(*out), (pa.int64(), pa.int64(), pa.int32(), pa.int32(), pa.int32()))], ["key", "item_id", "n_tokens", "n_agree", "first_token"])

        part = docs.select(F.col(key).cast("long").alias("key"), F.col(text).cast("string").alias("text")).mapInArrow(run, RESULT)
        found = part if found is None else found.unionByName(part)
    return (spark.createDataFrame([], RESULT) if found is None else found).withColumnRenamed("key", key)


def without_overlaps(docs: DataFrame, tests: DataFrame, *, text: str = "text") -> DataFrame:
    """The rows, with all their columns, whose text overlaps no item; each row is judged by itself, whatever its id."""
    at = docs.columns.index(text)
    for k, block in enumerate(_blocks(tests)):
        held = docs.sparkSession.sparkContext.broadcast(TestSet(block))

        def run(batches: Iterator[pa.RecordBatch], held=held) -> Iterator[pa.RecordBatch]:
            against, of = held.value, Chunks(xxhash.xxh64_intdigest, 500_000)
            for b in batches:
                for rows in pieces(b):
                    found = [tokens(t) for t in rows.column(at).to_pylist()]
                    yield rows.filter(pa.array([not against.overlaps(np.fromiter(map(of.__getitem__, w), np.uint64, len(w))) for w in found], pa.bool_()))

        # A block a pass: the test sets of two blocks are never in one task.
        docs = (written(docs, "held-out") if k else docs).mapInArrow(run, docs.schema)
    return docs


def op7_decontamination(spark: SparkSession, sf_dir: str) -> DataFrame:
    return overlaps(table(spark, sf_dir, "documents"), table(spark, sf_dir, "benchmark"))
