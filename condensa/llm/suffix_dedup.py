"""Exact substring dedup by prefix doubling over synchronised positions.

Ranking every byte position in Spark moves a row a byte and round. Instead, ranks are doubled inside each text first
(names of 1, 2, 4 ... 64 bytes, then the whole length, each from the pair of the ranks at two offsets), and only runs of
positions go to Spark: in any window of ``length`` bytes, the least name of its 32-byte parts is the same wherever the
window occurs, so windows fall into runs that share that least name. Then Spark sorts and reranks at growing
lengths, and what is unique drops out:

1. runs sorted by (32-byte rank, rank of the run's whole stretch): a run with a new 32-byte rank is finished, a run whose
   stretch occurred before is covered, and first runs of an ambiguous rank go on;
2. their single windows sorted by the rank at the full length: every window but the first of a rank is covered.

Windows travel packed, a row a run, and runs of a part that very many texts share are dealt out by their windows' names.
Repeats inside a slice of a task's texts are settled before the shuffle. Ranks are 64-bit names.

Defined results: a null text is an empty one; texts under ``length`` bytes lose nothing; a null doc_id counts as the
smallest; rows that repeat id and text count as one row and each get its result.
"""

from __future__ import annotations

from collections.abc import Iterator

import numpy as np
import pyarrow as pa
from pyspark.sql import DataFrame, SparkSession
from pyspark.sql import functions as F

from .bpe import pieces
from .common import table, written

LENGTH, PART = 100, 32
GRAMS = LENGTH - PART + 1
LEAST_ID = -(1 << 63)
_RANDOM = np.random.default_rng(7)
BYTE_NAMES = _RANDOM.integers(0, 1 << 64, 256, np.uint64)
PLACES = _RANDOM.integers(0, 1 << 64, GRAMS, np.uint64) | np.uint64(1)
MULTIPLY = np.array([0x9E3779B97F4A7C15, 0xC2B2AE3D27D4EB4F, 0xD6E8FEB86659FD93], np.uint64)


def pair_names(a: np.ndarray, b: np.ndarray) -> np.ndarray:
    """Names of pairs of names."""
    x = a * MULTIPLY[0]
    x += (b ^ (b >> np.uint64(31))) * MULTIPLY[1]
    x ^= x >> np.uint64(29)
    x *= MULTIPLY[2]
    x ^= x >> np.uint64(32)
    return x


def doubled(raw: np.ndarray) -> tuple[np.ndarray, np.ndarray]:
    """Names at PART and LENGTH bytes of every position that has so many bytes left."""
    names, size, part = BYTE_NAMES[raw], 1, None
    while size * 2 <= LENGTH:
        names = pair_names(names[:-size], names[size:])
        size *= 2
        if size == PART:
            part = names
    rest = LENGTH - size
    return part, pair_names(names[: len(names) - rest], names[rest:])


def runs(part: np.ndarray, whole: np.ndarray) -> tuple[np.ndarray, np.ndarray, np.ndarray, np.ndarray, np.ndarray]:
    """Runs of windows with the same least part: start, length, that part, name of the stretch, and whether the part
    occurs more than once in it (its windows may then repeat inside the run)."""
    least, size = part, 1
    while size * 2 <= GRAMS:
        least = np.minimum(least[:-size], least[size:])
        size *= 2
    rest = GRAMS - size
    least = np.minimum(least[: len(least) - rest], least[rest:])
    cuts = np.concatenate([[0], np.flatnonzero(least[1:] != least[:-1]) + 1])
    sizes = np.diff(np.concatenate([cuts, [len(least)]]))
    if sizes.max() > GRAMS:  # periodic text: runs of at most GRAMS windows
        cuts = np.concatenate([np.arange(c, c + s, GRAMS) for c, s in zip(cuts.tolist(), sizes.tolist())])
        sizes = np.diff(np.concatenate([cuts, [len(least)]]))
    within = np.arange(len(least)) - np.repeat(cuts, sizes)
    stretch = pair_names(np.add.reduceat(whole * PLACES[within], cuts), sizes.astype(np.uint64))
    keys = least[cuts]
    inner = np.zeros(len(cuts), bool)
    for at in range(0, len(cuts), 4096):
        c, s = cuts[at : at + 4096], sizes[at : at + 4096]
        place = np.arange(2 * GRAMS - 1)
        hit = part[np.minimum(c[:, None] + place, len(part) - 1)] == keys[at : at + 4096, None]
        inner[at : at + 4096] = (hit & (place < (s + GRAMS - 1)[:, None])).sum(1) > 1
    return cuts, sizes, keys, stretch, inner


#: A run as it is dealt: ``place`` packs start, length and state, which keeps shuffled rows short and sorts by start.
RUNS = "doc bigint, place bigint, part bigint, stretch bigint"
#: States of a run: to be sorted; the same, and its windows may repeat inside it; covered; to be looked at window by window.
OPEN, INNER, COVERED, SPLIT = 0, 1, 2, 3


def _batch(doc, place, part, stretch) -> pa.RecordBatch:
    return pa.RecordBatch.from_arrays([pa.array(doc, pa.int64()), pa.array(place.astype(np.int64)), pa.array(part.view(np.int64)), pa.array(stretch.view(np.int64))], ["doc", "place", "part", "stretch"])


def _with_state(place: np.ndarray, state: np.ndarray) -> np.ndarray:
    return (place & ~7) | state


def _later_places(same: np.ndarray, doc: np.ndarray, start: np.ndarray) -> np.ndarray:
    """Rows of a class (``same`` as the row above) at another place than its first row; repeated rows share a place."""
    first = np.maximum.accumulate(np.where(same, 0, np.arange(len(same))))
    return same & ((doc != doc[first]) | (start != start[first]))


def _runs_of_texts(batches: Iterator[pa.RecordBatch]) -> Iterator[pa.RecordBatch]:
    for b in batches:
        for rows in pieces(b):
            found = []
            for doc, raw in zip(rows.column(0).to_pylist(), rows.column(1).to_pylist()):
                if raw and len(raw) >= LENGTH:
                    r = runs(*doubled(np.frombuffer(raw, np.uint8)))
                    found.append((np.full(len(r[0]), doc), *r))
            if not found:
                continue
            doc, start, n, part, stretch, inner = map(np.concatenate, zip(*found))
            order = np.lexsort((start, doc, stretch, part))
            doc, start, n, part, stretch, inner = (x[order] for x in (doc, start, n, part, stretch, inner))
            same = np.concatenate([[False], (part[1:] == part[:-1]) & (stretch[1:] == stretch[:-1])])
            yield _batch(doc, (start << 10) | (n << 3) | np.where(_later_places(same, doc, start), COVERED, np.where(inner, INNER, OPEN)), part, stretch)


def _rerank_runs(batches: Iterator[pa.RecordBatch]) -> Iterator[pa.RecordBatch]:
    """Rows come sorted by part, stretch, doc, start. All but the first of a stretch are covered; the first ones are
    split if their part has several stretches or repeats inside them, else finished. Held over batch ends: the first
    row of the current stretch, how many stretches its part has had, and that row again if nothing is decided on it."""
    lead, stretches, open_row = None, 0, None
    for b in batches:
        x = [c.to_numpy(zero_copy_only=False) for c in b.columns]
        settled = x[1] & 7 == COVERED
        if settled.any():
            yield _batch(*(c[settled] for c in x))
        x = [c[~settled] for c in x]
        if not len(x[0]):
            continue
        if lead is not None:
            x = [np.concatenate([np.array([v], c.dtype), c]) for v, c in zip(lead, x)]
        doc, place, part, stretch = x
        start, state = place >> 10, place & 7
        same = np.concatenate([[False], (part[1:] == part[:-1]) & (stretch[1:] == stretch[:-1])])
        heads = np.flatnonzero(~same)
        group = np.cumsum(np.concatenate([[True], part[heads][1:] != part[heads][:-1]])) - 1
        sizes = np.bincount(group)
        if lead is not None:
            sizes[0] += stretches - 1
        out = np.where(_later_places(same, doc, start), COVERED, OPEN)
        out[heads] = np.where((sizes[group] > 1) | (state[heads] == INNER), SPLIT, OPEN)
        if lead is not None:
            out[0] = OPEN  # decided before, or below
            if open_row is not None and sizes[0] > 1:
                one = [np.array([v], c.dtype) for v, c in zip(open_row, x)]
                yield _batch(one[0], _with_state(one[1], np.array([SPLIT])), one[2], one[3])
                open_row = None
        rows = np.flatnonzero(out != OPEN)
        if len(rows):
            yield _batch(doc[rows], _with_state(place[rows], out[rows]), part[rows], stretch[rows])
        h = heads[-1]
        if not (lead is not None and h == 0):
            alone = sizes[group[-1]] == 1 and state[h] != INNER
            open_row = tuple(c[h] for c in x) if alone else None
        lead, stretches = tuple(c[h] for c in x), int(sizes[group[-1]])


#: Split runs of one part that a task compares; more are dealt out by the windows' names.
MOST_SPLIT = 4096
WINDOWS = "deal bigint, doc bigint, start int, offsets binary, names binary"


def _windows(batches: Iterator[pa.RecordBatch]) -> Iterator[pa.RecordBatch]:
    """The windows of each run to be split, packed: names and their offsets from the run's start."""
    for b in batches:
        for rows in pieces(b):
            out = []
            for doc, raw, spans in zip(*(c.to_pylist() for c in rows.columns[1:])):
                _, whole = doubled(np.frombuffer(raw, np.uint8))
                for place, part, shards in {(x["place"], x["part"], x["shards"]) for x in spans}:
                    s, n = place >> 10, (place >> 3) & 127
                    names, at = whole[s : s + n], np.arange(n, dtype=np.uint8)
                    if shards == 1:
                        out.append((part, doc, s, at.tobytes(), names.tobytes()))
                        continue
                    own = (names % np.uint64(shards)).astype(np.int64)
                    for k in np.unique(own).tolist():
                        out.append((part ^ (k + 1), doc, s, at[own == k].tobytes(), names[own == k].tobytes()))
            if out:
                yield pa.RecordBatch.from_arrays([pa.array(c, t) for c, t in zip(zip(*out), (pa.int64(), pa.int64(), pa.int32(), pa.binary(), pa.binary()))], [c.split()[0] for c in WINDOWS.split(", ")])


def _rerank_windows(batches: Iterator[pa.RecordBatch]) -> Iterator[pa.RecordBatch]:
    """Rows come sorted by deal; of equal names of a deal all but the first place are covered. Whole deals are treated
    together, of bounded size each; what is held over batch ends is the last deal."""

    def covered(rows: list[tuple]) -> pa.RecordBatch:
        n = np.array([len(r[3]) for r in rows])
        doc, deal = np.repeat(np.array([r[1] for r in rows], np.int64), n), np.repeat(np.array([r[0] for r in rows], np.int64), n)
        start = np.repeat(np.array([r[2] for r in rows], np.int64), n) + np.frombuffer(b"".join(r[3] for r in rows), np.uint8)
        names = np.frombuffer(b"".join(r[4] for r in rows), np.uint64)
        order = np.lexsort((start, doc, names, deal))
        doc, start, names, deal = doc[order], start[order], names[order], deal[order]
        later = _later_places(np.concatenate([[False], (names[1:] == names[:-1]) & (deal[1:] == deal[:-1])]), doc, start)
        doc, start = doc[later], start[later]
        order = np.lexsort((start, doc))
        doc, start = doc[order], start[order]
        fresh = np.concatenate([[True], (doc[1:] != doc[:-1]) | (start[1:] > start[:-1] + 1)]) if len(doc) else np.empty(0, bool)
        cuts = np.flatnonzero(fresh)
        ends = np.concatenate([cuts[1:], [len(doc)]]) - 1 if len(cuts) else cuts
        return pa.RecordBatch.from_arrays([pa.array(doc[cuts]), pa.array(start[cuts].astype(np.int32)), pa.array((start[ends] - start[cuts] + 1).astype(np.int32))], ["doc", "start", "n"])

    held: list[tuple] = []
    for b in batches:
        held += zip(*(c.to_pylist() for c in b.columns))
        upto = next((k for k in range(len(held) - 1, -1, -1) if held[k][0] != held[-1][0]), -1) + 1 if held else 0
        if upto:
            yield covered(held[:upto])
            held = held[upto:]
    if held:
        yield covered(held)


def repeated_windows(docs: DataFrame) -> DataFrame:
    """Covered windows as runs: ``doc``, ``start`` and ``n`` windows from there. ``docs``: doc_id, doc, raw (bytes)."""
    opened = docs.select("doc", "raw").where(F.octet_length("raw") >= LENGTH).mapInArrow(_runs_of_texts, RUNS)
    # Covered rows only pass through: they are dealt by place instead of by part.
    state = F.col("place").bitwiseAND(F.lit(7))
    dealt = F.when(state == COVERED, F.xxhash64("doc", "place")).otherwise(F.col("part"))
    ranked = written(opened.repartition(dealt).sortWithinPartitions("part", "stretch", "doc", "place").mapInArrow(_rerank_runs, RUNS).select("doc", "place", F.when(state == SPLIT, F.col("part")).alias("part")), "runs")
    split = ranked.where(state == SPLIT)
    hot = written(split.groupBy("part").count().where(F.col("count") > MOST_SPLIT).select("part", F.ceil(F.col("count") / MOST_SPLIT).alias("shards")), "hot-parts")
    spans = split.join(hot, "part", "left").groupBy("doc").agg(F.collect_list(F.struct("place", "part", F.coalesce("shards", F.lit(1)).alias("shards"))).alias("spans"))
    # The same columns as in the last join, so that both read one exchange of the texts.
    windows = docs.select("doc_id", "doc", "raw").join(spans.hint("merge"), "doc").select("doc_id", "doc", "raw", "spans").mapInArrow(_windows, WINDOWS)
    settled = windows.repartition("deal").sortWithinPartitions("deal").mapInArrow(_rerank_windows, "doc bigint, start int, n int")
    done = ranked.where(state == COVERED).select("doc", F.shiftright("place", 10).cast("int").alias("start"), F.shiftright("place", 3).bitwiseAND(F.lit(127)).cast("int").alias("n"))
    return done.unionByName(settled)


CUT = "doc_id bigint, n_bytes bigint, n_removed bigint, n_spans bigint, kept binary, spans array<struct<start:int,stop:int>>"


def _cut(batches: Iterator[pa.RecordBatch]) -> Iterator[pa.RecordBatch]:
    for b in batches:
        for rows in pieces(b):
            out = []
            for doc, raw, found in zip(*(c.to_pylist() for c in rows.columns)):
                raw, spans = raw or b"", []
                if found:
                    edge = np.zeros(len(raw) + 1, np.int64)
                    for x in found:
                        edge[x["start"]] += 1
                        edge[x["start"] + x["n"] + LENGTH - 1] -= 1
                    gone = np.concatenate([[False], np.cumsum(edge)[:-1] > 0, [False]])
                    flips = np.flatnonzero(gone[1:] != gone[:-1]).tolist()
                    spans = list(zip(flips[::2], flips[1::2]))
                stops = [0, *(e for _, e in spans)]
                kept = b"".join(raw[a:s] for a, s in zip(stops, [*(s for s, _ in spans), len(raw)])) if spans else raw
                out.append((doc, len(raw), len(raw) - len(kept), len(spans), kept, [{"start": s, "stop": e} for s, e in spans]))
            types = (pa.int64(), pa.int64(), pa.int64(), pa.int64(), pa.binary(), pa.list_(pa.struct([("start", pa.int32()), ("stop", pa.int32())])))
            yield pa.RecordBatch.from_arrays([pa.array(c, t) for c, t in zip(zip(*out), types)], ["doc_id", "n_bytes", "n_removed", "n_spans", "kept", "spans"])


def remove_repeats(docs: DataFrame, *, key: str = "doc_id", text: str = "text") -> DataFrame:
    """``doc_id``, ``n_bytes``, ``n_removed``, ``n_spans``, the ``kept`` bytes and the removed byte ``spans`` of every row."""
    raw = docs.select(F.col(key).cast("long").alias("doc_id"), F.coalesce(F.col(key).cast("long"), F.lit(LEAST_ID)).alias("doc"), F.coalesce(F.col(text).cast("string").cast("binary"), F.lit(b"")).alias("raw"))
    found = repeated_windows(raw).groupBy("doc").agg(F.collect_list(F.struct("start", "n")).alias("found"))
    return raw.select("doc_id", "doc", "raw").join(found.hint("merge"), "doc", "left").select("doc_id", "raw", "found").mapInArrow(_cut, CUT)


def op6_suffix_dedup(spark: SparkSession, sf_dir: str) -> DataFrame:
    return remove_repeats(table(spark, sf_dir, "documents")).select("doc_id", "n_bytes", "n_removed", "n_spans", F.sha2("kept", 256).alias("kept_sha256"))
