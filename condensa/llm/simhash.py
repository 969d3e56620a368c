"""SimHash near-duplicates with a Gray-order hierarchical index.

Fingerprints within ``BITS_APART`` bits agree on at least two of five bit blocks, so the distinct fingerprints are
dealt by each pair of blocks (an exact key, ten rows a fingerprint; keys of one fingerprint go no further). Inside the keys,
:class:`GrayIndex` sorts them by Gray rank, factors the bits that neighbours share into upper nodes, and drops whole
groups once the differences counted so far exceed the limit. A key that holds very many fingerprints is dealt to several
tasks by pairs of chunks.

Copies collapse to one fingerprint before the search; links inside a key leave as a spanning forest.

Defined results: a null, empty or blank text has the fingerprint zero and links like any other; a null doc_id takes
part, and is a class id only where its class has no other id; repeated rows each give a row.
"""

from __future__ import annotations

from collections.abc import Iterator
from itertools import combinations

import numpy as np
import pyarrow as pa
import xxhash
from pyspark.sql import DataFrame, SparkSession
from pyspark.sql import functions as F

from .bpe import pieces
from .common import sieve, table, written
from .components import connected_components

SEED, SHINGLE, BITS_APART = 42, 3, 3
#: Block sizes by the most bits apart: at least two blocks of each agree.
BLOCKS = {3: (13, 13, 13, 13, 12), 6: (8, 8, 8, 8, 8, 8, 8, 8)}
#: Bins of a shingle sketch, and the standard deviations below the wanted similarity down to which the part of the bins in
#: use that agree lets a pair be verified: 0.62 of 64 bins, less of a short text's fewer ones, for a similarity of 0.8.
BINS, SIMILAR, DEVIATIONS = 64, 0.8, 3.6
#: Bins of a band: texts that agree on all bins of any band are candidates whatever their fingerprints. Of pairs of similarity
#: 0.8, all but 0.02 % share one of 16 bands.
BAND = 4
#: The bins that lend an empty bin their hash, in the order in which each of them is asked.
LENDERS = np.argsort(np.random.default_rng(SEED).random((BINS, BINS)), axis=1)
#: One link in so many verified pairs, and the rounds of one candidate a node go on.
FEW = 24
SKETCH = [f"s{k}" for k in range(BINS // 8)]
#: Fingerprints of one key that a task takes before the key is dealt to several.
CHUNK = 1024
#: Nodes of an index, and pairs of words, that a search holds at once.
NODES = 1 << 14


def fingerprint(text: str | None, shingle: int = SHINGLE) -> int:
    """Unsigned 64-bit SimHash of the word shingles of a text, A-Z lower-cased."""
    words = (text or "").encode().lower().split()  # of bytes: ASCII letters and ASCII white space only
    if not words:
        return 0
    if len(words) < shingle:
        return xxhash.xxh64_intdigest(b" ".join(words), SEED)
    joined = b" ".join(words)
    ends = np.cumsum(np.fromiter(map(len, words), np.int64, len(words)) + 1) - 1
    starts = np.concatenate([[0], ends[:-1] + 1])[: len(words) - shingle + 1].tolist()
    digest = xxhash.xxh64_intdigest
    hashes = np.array([digest(joined[s:e], SEED) for s, e in zip(starts, ends[shingle - 1 :].tolist())], np.uint64)
    ones = np.zeros(64, np.int64)
    for k in range(0, len(hashes), 1 << 15):
        ones += np.unpackbits(hashes[k : k + (1 << 15)].astype("<u8").view(np.uint8).reshape(-1, 8), axis=1, bitorder="little").sum(axis=0, dtype=np.int64)
    return int(np.packbits(2 * ones > len(hashes), bitorder="little").view("<u8")[0])


def vocabulary_fingerprint(text: str | None) -> int:
    """SimHash of the distinct words of a text, A-Z lower-cased: a few changed words change few bits of it."""
    words = set((text or "").encode().lower().split())
    if not words:
        return 0
    hashes = np.fromiter((xxhash.xxh64_intdigest(w, SEED) for w in words), np.uint64, len(words))
    ones = np.unpackbits(hashes.astype("<u8").view(np.uint8).reshape(-1, 8), axis=1, bitorder="little").sum(axis=0, dtype=np.int64)
    return int(np.packbits(2 * ones > len(hashes), bitorder="little").view("<u8")[0])


def shingle_set(text: str | None, shingle: int) -> np.ndarray:
    """Sorted hashes of the distinct word shingles of a text, A-Z lower-cased (fewer words: the whole text; none: empty)."""
    words = (text or "").encode().lower().split()
    whole = {xxhash.xxh64_intdigest(b" ".join(words[k : k + shingle])) for k in range(max(1, len(words) - shingle + 1))} if words else set()
    return np.sort(np.fromiter(whole, np.uint64, len(whole)))


def sketch(hashes: np.ndarray) -> np.ndarray:
    """One byte for each of ``BINS`` bins of sorted hashes: of the bin's least hash, or 0 where it has none."""
    out = np.zeros(BINS, np.uint8)
    bins, first = np.unique(hashes >> np.uint64(64 - BINS.bit_length() + 1), return_index=True)
    out[bins.astype(np.int64)] = hashes[first] % np.uint64(255) + np.uint64(1)
    return out


def bands(hashes: np.ndarray) -> list[int]:
    """A signed 64-bit key for each band of sorted hashes: of the least hashes of its bins, an empty bin with the hash of the first
    of its lenders that has one (no hashes: no keys)."""
    if not len(hashes):
        return []
    least, full = np.zeros(BINS, np.uint64), np.zeros(BINS, bool)
    at, first = np.unique(hashes >> np.uint64(64 - BINS.bit_length() + 1), return_index=True)
    at = at.astype(np.int64)
    least[at], full[at] = hashes[first], True
    lent = np.where(full, np.arange(BINS), LENDERS[np.arange(BINS), full[LENDERS].argmax(1)])
    return [xxhash.xxh64_intdigest(x.tobytes(), k) - (1 << 63) for k, x in enumerate(least[lent].reshape(-1, BAND))]


def fingerprints(docs: DataFrame, *, key: str = "doc_id", text: str = "text", of=fingerprint) -> DataFrame:
    """``key`` and ``fp``, the fingerprint's 64 bits as a signed long."""

    def run(batches: Iterator[pa.RecordBatch]) -> Iterator[pa.RecordBatch]:
        for b in batches:
            for rows in pieces(b):
                fp = np.array([of(t) for t in rows.column(1).to_pylist()], np.uint64).view(np.int64)
                yield pa.RecordBatch.from_arrays([rows.column(0), pa.array(fp)], ["key", "fp"])

    kind = docs.schema[key].dataType.simpleString()
    return docs.select(F.col(key).alias("key"), F.col(text).cast("string").alias("text")).mapInArrow(run, f"key {kind}, fp bigint").withColumnRenamed("key", key)


def gray_rank(x: np.ndarray) -> np.ndarray:
    """Position of each 64-bit word in the Gray sequence: every bit is the parity of itself and those above."""
    x = x.copy()
    for s in (1, 2, 4, 8, 16, 32):
        x ^= x >> np.uint64(s)
    return x


class GrayIndex:
    """Words sorted by group and, inside, by Gray rank, under nodes of ``fan`` children. A node has the mask of bits on which all
    words below agree (``whole``; ``masks`` are without those its parent already has) and their values."""

    def __init__(self, words: np.ndarray, group: np.ndarray | None = None, fan: int = 16):
        group = np.zeros(len(words), np.int64) if group is None else group
        self.order = np.lexsort((gray_rank(words), group))
        self.words, self.fan = words[self.order], fan
        group = group[self.order]
        cuts = np.concatenate([[0], np.flatnonzero(np.diff(group)) + 1, [len(group)]]).astype(np.int64)
        self.ends = np.repeat(cuts[1:], np.diff(cuts))
        every = np.uint64(0xFFFFFFFFFFFFFFFF)
        self.whole, self.values = [np.full(len(words), every)], [self.words]
        while len(self.whole[-1]) > 1:
            at = np.arange(0, len(self.whole[-1]), fan)
            ones = np.bitwise_and.reduceat(self.whole[-1] & self.values[-1], at)
            zeros = np.bitwise_and.reduceat(self.whole[-1] & ~self.values[-1], at)
            self.whole.append(ones | zeros)
            self.values.append(ones)
        self.masks = list(self.whole)
        for k in range(len(self.whole) - 1):
            self.masks[k] = self.whole[k] & ~self.whole[k + 1][np.arange(len(self.whole[k])) // fan]

    def pairs(self, limit: int, block: int = 4096) -> Iterator[tuple[np.ndarray, np.ndarray]]:
        """Arrays of positions (a, b), a before b in the index, of one group and at most ``limit`` bits apart, each pair once. Every word asks
        the words behind it in its group, from the level on which these have at most ``fan`` nodes, the lowest upper one at least."""
        n, top = len(self.words), len(self.whole) - 1
        left = self.ends - np.arange(n) - 1
        start = np.minimum(top, np.maximum(1, np.floor(np.log(np.maximum(left, 1)) / np.log(self.fan)).astype(np.int64)))
        asks = np.flatnonzero(left > 0)
        for level in np.unique(start[asks]).tolist():
            mine, span = asks[start[asks] == level], self.fan**level
            for at in range(0, len(mine), block):
                q = mine[at : at + block]
                first, last = (q + 1) // span, (self.ends[q] - 1) // span
                many = last - first + 1
                node = np.arange(many.sum()) - np.repeat(np.cumsum(many) - many, many) + np.repeat(first, many)
                q = np.repeat(q, many)
                apart = np.bitwise_count((self.words[q] ^ self.values[level][node]) & self.whole[level][node]).astype(np.int64)
                # Depth first, so many nodes at a time: what is held follows neither the block's words nor the pairs found.
                todo = [(level, q, node, apart)]
                while todo:
                    down, q, node, apart = todo.pop()
                    near = apart <= limit
                    q, node, apart = q[near], node[near], apart[near]
                    if len(q) > NODES:
                        todo += [(down, q[k : k + NODES], node[k : k + NODES], apart[k : k + NODES]) for k in range(0, len(q), NODES)]
                    elif not down:
                        yield self.order[q], self.order[node]
                    elif len(q):
                        child, width = node[:, None] * self.fan + np.arange(self.fan), self.fan ** (down - 1)
                        real = (child * width < self.ends[q][:, None]) & ((child + 1) * width > q[:, None] + 1)
                        q, apart, node = np.broadcast_to(q[:, None], child.shape)[real], np.broadcast_to(apart[:, None], child.shape)[real], child[real]
                        apart = apart + np.bitwise_count((self.words[q] ^ self.values[down - 1][node]) & self.masks[down - 1][node])
                        todo.append((down - 1, q, node, apart))


def forest(n: int, a: np.ndarray, b: np.ndarray, root: np.ndarray | None = None) -> np.ndarray:
    """Smallest position linked to each of n positions, given pairs and what was known before."""
    root = np.arange(n) if root is None else root
    while True:
        x, y = root[a], root[b]
        lo, hi = np.minimum(x, y), np.maximum(x, y)
        if not (lo < hi).any():
            return root
        np.minimum.at(root, hi, lo)
        while (jumped := root[root]).tolist() != root.tolist():
            root = jumped


def linked_in_groups(group: np.ndarray, words: np.ndarray, limit: int) -> tuple[np.ndarray, np.ndarray]:
    """Links, as positions, among words of the same group, that span the components."""
    root = np.arange(len(words))
    for a, b in GrayIndex(words, group).pairs(limit):
        root = forest(len(words), a, b, root)
    moved = np.flatnonzero(root != np.arange(len(words)))
    return moved, root[moved]


def near_in_groups(group: np.ndarray, words: np.ndarray, known: np.ndarray, limit: int) -> np.ndarray:
    """Marks of the positions that have another of their group, of another class, whose word is at most ``limit`` bits apart."""
    order = np.lexsort((words, group))
    group, words, known = group[order], words[order], known[order]
    new = np.concatenate([[True], (group[1:] != group[:-1]) | (words[1:] != words[:-1])])
    at = np.flatnonzero(new)
    lo, hi = np.minimum.reduceat(known, at), np.maximum.reduceat(known, at)
    near = lo < hi
    for a, b in GrayIndex(words[at], group[at]).pairs(limit):
        other = (lo[a] != hi[b]) | (hi[a] != lo[b])
        near[a[other]] = near[b[other]] = True
    out = np.zeros(len(order), bool)
    out[order] = near[np.cumsum(new) - 1]
    return out


def likely_in_groups(group: np.ndarray, words: np.ndarray, sketches: np.ndarray, known: np.ndarray, node: np.ndarray, limit: int, turn: int) -> tuple[np.ndarray, np.ndarray, np.ndarray]:
    """Of the pairs of a group whose words are near, whose sketches agree and whose classes (``known``) differ, the partner of highest
    rank of each position, as (partner, position, rank): ranks are the agreement at turn 0, and another random order of the pairs
    at each later turn."""
    found = (np.empty(0, np.int64), np.empty(0, np.int64), np.empty(0))
    for a, b in GrayIndex(words, group).pairs(limit):
        new = known[a] != known[b]
        a, b = a[new], b[new]
        x, y = sketches[a], sketches[b]
        used = ((x | y) > 0).sum(1)
        agree = np.where(used > 0, ((x == y) & (x > 0)).sum(1) / np.maximum(used, 1), 1.0)
        keep = agree >= SIMILAR - DEVIATIONS * np.sqrt(SIMILAR * (1 - SIMILAR) / np.maximum(used, 1))
        a, b, agree = a[keep], b[keep], agree[keep]
        if turn:
            mixed = (node[a] ^ node[b]).view(np.uint64) * np.uint64(2 * turn + 1) * np.uint64(0x9E3779B97F4A7C15)
            agree = ((mixed ^ (mixed >> np.uint64(29))) * np.uint64(0xBF58476D1CE4E5B9) >> np.uint64(11)).astype(float)
        if len(a):
            found = _best(*map(np.concatenate, zip(found, (a, b, agree), (b, a, agree))))
    return found


def _best(a: np.ndarray, b: np.ndarray, rank: np.ndarray) -> tuple[np.ndarray, np.ndarray, np.ndarray]:
    order = np.lexsort((a, -rank, b))
    order = order[np.unique(b[order], return_index=True)[1]]
    return a[order], b[order], rank[order]


#: Shingles of a text up to which its set goes into a group whole; of larger ones half, a quarter, ... go, by the hashes' lowest bits.
WHOLE_SET = 2048


#: Hashes of a group that are numbered at once, and rows of the table of its pairs.
HASHES_AT_ONCE, ROWS_AT_ONCE = 1 << 18, 256


def shared_counts(sets: list[np.ndarray], columns: int = 1024) -> np.ndarray:
    """How many hashes each two sets (sorted) share. Hashes of one set alone are left out, the others are columns of a matrix
    whose product with itself has the counts; a range of hashes and, in it, a block of columns at a time."""
    out = np.zeros((len(sets), len(sets)), np.float32)
    ranges = sum(map(len, sets)) // HASHES_AT_ONCE + 1
    cuts = [np.concatenate([[0], np.searchsorted(x, np.array([(k << 64) // ranges for k in range(1, ranges)], np.uint64)), [len(x)]]) for x in sets]
    for k in range(ranges):
        part = [x[c[k] : c[k + 1]] for x, c in zip(sets, cuts)]
        at = np.repeat(np.arange(len(sets)), [len(x) for x in part])
        _, column, n = np.unique(np.concatenate([np.empty(0, np.uint64), *part]), return_inverse=True, return_counts=True)
        common = n > 1
        place = np.cumsum(common) - 1
        at, column = at[common[column]], place[column[common[column]]]
        order = np.argsort(column, kind="stable")
        at, column = at[order], column[order]
        for lo in range(0, int(common.sum()), columns):
            i, j = np.searchsorted(column, [lo, lo + columns])
            m = np.zeros((len(sets), min(columns, int(common.sum()) - lo)), np.float32)
            m[at[i:j], column[i:j] - lo] = 1
            for r in range(0, len(sets), ROWS_AT_ONCE):
                out[r : r + ROWS_AT_ONCE] += m[r : r + ROWS_AT_ONCE] @ m.T
    return out


def links_of_group(known: np.ndarray, sizes: np.ndarray, sets: list[np.ndarray], similarity: float) -> tuple[list[tuple[int, int]], list[tuple[int, int]]]:
    """Of texts of one group: the classes that links between them join, as a spanning forest (class, class), and the pairs of
    texts, by position, whose samples are similar enough to look at whole. Texts of at most WHOLE_SET shingles have their sets
    here, so their links are exact and whatever number of pairs is compared, no more than a forest leaves the task."""
    level = np.maximum(0, np.ceil(np.log2(np.maximum(sizes, 1) / WHOLE_SET))).astype(np.int64)
    names, root = np.unique(known, return_inverse=True)
    first, unsure = np.arange(len(names)), []
    for lv in np.unique(level).tolist():
        here = np.flatnonzero((level == lv) | (level == lv - 1))  # sizes further apart are no links
        own = [sets[k][(sets[k] & np.uint64((1 << lv) - 1)) == 0] for k in here]
        n = np.array([len(x) for x in own], np.float32)
        shared = shared_counts(own)
        for r in range(0, len(here), ROWS_AT_ONCE):
            rows = slice(r, r + ROWS_AT_ONCE)
            both, mine = n[rows, None] + n[None, :], here[rows]
            union = np.maximum(both - shared[rows], 1)
            least = similarity if lv == 0 else similarity - DEVIATIONS * np.sqrt(similarity * (1 - similarity) / union)
            near = ((shared[rows] >= least * union) | (both == 0)) & (known[mine][:, None] != known[here][None, :]) & (np.maximum(level[mine][:, None], level[here][None, :]) == lv)
            a, b = np.nonzero(np.triu(near, 1 + r))
            a, b = mine[a], here[b]
            if lv == 0:
                first = forest(len(names), root[a], root[b], first)
            else:
                unsure += zip(a.tolist(), b.tolist())
    moved = np.flatnonzero(first != np.arange(len(names)))
    return list(zip(names[moved].tolist(), names[first[moved]].tolist())), unsure


def _keys(fp, blocks):
    """The bits of each pair of blocks, with the pair's number."""
    masks, low = [], 0
    for size in blocks:
        masks.append(((1 << size) - 1) << low)
        low += size
    signed = lambda x: x - (1 << 64) if x >> 63 else x
    return F.array(*[F.struct(F.lit(k).alias("pair"), fp.bitwiseAND(F.lit(signed(masks[i] | masks[j]))).alias("bits")) for k, (i, j) in enumerate(combinations(range(len(blocks)), 2))])


def _by_groups(rows: DataFrame, of, out: str) -> DataFrame:
    """``of`` the columns (deal, ..., node, ...) of whole groups of rows, sorted by deal and node."""
    names = [c.split()[0] for c in out.split(", ")]

    def run(batches: Iterator[pa.RecordBatch]) -> Iterator[pa.RecordBatch]:
        """Rows come sorted by deal; a group is kept whole over batch ends."""
        held = None
        for batch in batches:
            new = [c.to_numpy(zero_copy_only=False) for c in batch.columns]
            held = new if held is None else [np.concatenate(x) for x in zip(held, new)]
            if len(held[0]) and (upto := int(np.searchsorted(held[0], held[0][-1]))):
                yield pa.RecordBatch.from_arrays(list(map(pa.array, of(*(c[:upto] for c in held)))), names)
                held = [c[upto:] for c in held]
        if held is not None and len(held[0]):
            yield pa.RecordBatch.from_arrays(list(map(pa.array, of(*held))), names)

    return rows.repartition("deal").sortWithinPartitions("deal", "node").mapInArrow(run, out)


def _dealt(nodes: DataFrame, limit: int, of, out: str, attach: DataFrame | None = None) -> DataFrame:
    """``of`` the columns (deal, fp, node, ...) of whole groups of nodes that share a key, sorted by deal and node. Nodes with
    ``bands`` are dealt by those too, with the fingerprint 0, so that all that share a band are near each other. Keys of one node, and with
    ``known`` of one class, go no further. ``attach``: more columns by node, joined to what is left; of keys that have the same nodes
    one is left."""
    more = [c for c in nodes.columns if c not in ("fp", "node", "bands")]
    apart = "known" if "known" in more else "node"

    keys = F.transform(_keys(F.col("fp"), BLOCKS[limit]), lambda k: F.struct(F.col("fp"), F.xxhash64(k["pair"], k["bits"]).alias("deal")))
    if "bands" in nodes.columns:
        keys = F.concat(keys, F.transform("bands", lambda k: F.struct(F.lit(0).cast("long").alias("fp"), k.alias("deal"))))
    dealt = nodes.select("node", *more, F.explode(keys).alias("k")).select("k.fp", "node", *more, "k.deal")
    # A key above CHUNK rows is dealt by pairs of chunks: each of its rows goes to every pair that has its chunk.
    measures = [F.min(apart).alias("lo"), F.max(apart).alias("hi"), F.count("*").alias("n")]
    if attach is not None:
        measures += [F.bit_xor("node").alias("plain"), F.bit_xor(F.xxhash64("node")).alias("mixed")]
    wanted = dealt.groupBy("deal").agg(*measures).where("lo <> hi")
    if attach is not None:
        wanted = wanted.groupBy("lo", "hi", "n", "plain", "mixed").agg(F.min("deal").alias("deal"))
    wanted = written(wanted.select(F.col("deal").alias("key"), F.when(F.col("n") > CHUNK, F.ceil(F.col("n") / CHUNK)).alias("chunks")), "keys")
    marked = dealt.join(wanted, dealt["deal"] == wanted["key"])
    own = F.pmod(F.xxhash64("node"), F.col("chunks"))
    spread = F.when(F.col("chunks").isNull(), F.array(F.col("deal"))).otherwise(
        F.transform(F.sequence(F.lit(0).cast("long"), F.col("chunks") - 1), lambda other: F.xxhash64("deal", F.least(own, other), F.greatest(own, other))))
    rows = marked.select(F.explode(spread).alias("deal"), "fp", "node", *more)
    if attach is not None:
        rows = written(rows, "open-rows").join(attach, "node").select("deal", "fp", "node", *more, *[c for c in attach.columns if c != "node"])
    return _by_groups(rows, of, out)


def near_links(nodes: DataFrame, limit: int = BITS_APART) -> DataFrame:
    """Links (a, b) that span the components of nodes whose fingerprints are at most ``limit`` bits apart. ``nodes``:
    node (long) and fp, written, one row a node."""

    def of(deal, fp, node):
        a, b = linked_in_groups(deal, fp.view(np.uint64), limit)
        return node[a], node[b]

    return _dealt(nodes, limit, of, "a bigint, b bigint").distinct()


def likely_pairs(nodes: DataFrame, limit: int, turn: int) -> DataFrame:
    """Pairs (a < b) of nodes (node, fp, known, the sketch and its bands, written) at most ``limit`` bits apart or in one band,
    whose sketches agree and whose known classes differ: the one of highest rank of each node (see likely_in_groups). Most nodes
    share a key by chance only, so rows are dealt without sketches; those with a near node in their key get them and are dealt again."""

    def near(deal, fp, node, known):
        keep = near_in_groups(deal, fp.view(np.uint64), known, limit)
        return deal[keep], fp[keep], node[keep], known[keep]

    def of(deal, fp, node, known, *parts):
        sketches = np.stack(parts, axis=1).astype("<i8").view(np.uint8)
        a, b, agree = likely_in_groups(deal, fp.view(np.uint64), sketches, known, node, limit, turn)
        return node[a], node[b], agree

    rows = _dealt(nodes.select("fp", "node", "known", "bands"), limit, near, "deal bigint, fp bigint, node bigint, known bigint")
    rows = rows.join(nodes.select("node", *SKETCH), "node").select("deal", "fp", "node", "known", *SKETCH)
    found = _by_groups(rows, of, "a bigint, b bigint, agree double")
    found = found.groupBy("b").agg(F.max_by("a", F.struct("agree", "a")).alias("a"))
    return found.select(F.least("a", "b").alias("a"), F.greatest("a", "b").alias("b")).distinct()


def links_by_sets(nodes: DataFrame, sets: DataFrame, limit: int, similarity: float) -> tuple[DataFrame, DataFrame]:
    """All links between the classes of nodes (node, fp, known, bands) that share a key or a band, as (a, b) that span them, from the nodes' sets
    (node, n, grams); and the pairs of texts too large for it that are still to be looked at."""

    def of(deal, fp, node, known, n, grams):
        cuts = np.concatenate([[0], np.flatnonzero(np.diff(deal)) + 1, [len(deal)]]).tolist()
        a, b, sure = [], [], []
        for i, j in zip(cuts, cuts[1:]):
            links, unsure = links_of_group(known[i:j], n[i:j], [np.frombuffer(x, np.uint64) for x in grams[i:j]], similarity)
            for x, y in links:
                a.append(x), b.append(y), sure.append(True)
            for x, y in unsure:
                a.append(node[i + x]), b.append(node[i + y]), sure.append(False)
        return np.array(a, np.int64), np.array(b, np.int64), np.array(sure, bool)

    found = written(_dealt(nodes.select("fp", "node", "known", "bands"), limit, of, "a bigint, b bigint, sure boolean", sets).distinct(), "class-links")
    return found.where("sure").select("a", "b"), found.where("not sure").select("a", "b")


def near_duplicate_classes(docs: DataFrame, *, key: str = "doc_id", text: str = "text") -> DataFrame:
    """``key``, ``fp`` and ``component_id`` (smallest key that can be reached over links)."""
    prints = written(fingerprints(docs, key=key, text=text), "fingerprints")
    words = written(prints.groupBy("fp").agg(F.min(key).alias("first")), "words")
    roots = connected_components(near_links(words.select("fp", F.col("fp").alias("node"))))
    return prints.join(_named(words, roots, "fp"), "fp").select(key, "fp", "component_id")


def _named(nodes: DataFrame, roots: DataFrame, node: str) -> DataFrame:
    """``node``, its ``root`` and ``component_id``, the smallest ``first`` of its component."""
    rooted = written(nodes.join(roots.withColumnRenamed("node", node), node, "left").withColumn("root", F.coalesce("root", node)), "rooted")
    least = written(rooted.groupBy("root").agg(F.min("first").alias("component_id")), "least")
    return written(rooted.join(least, "root").select(node, "root", "component_id"), "named")


def _prints_and_sketches(docs: DataFrame, shingle: int) -> DataFrame:
    """``id``, ``node``, the vocabulary fingerprint ``fp``, the sketch and its bands of every row of ``docs`` (id, node, text)."""
    kind = docs.schema["id"].dataType.simpleString()

    def run(batches: Iterator[pa.RecordBatch]) -> Iterator[pa.RecordBatch]:
        for b in batches:
            for rows in pieces(b):
                texts = rows.column(1).to_pylist()
                fp = np.array([vocabulary_fingerprint(t) for t in texts], np.uint64).view(np.int64)
                sets = [shingle_set(t, shingle) for t in texts]
                parts = np.array([sketch(x) for x in sets], np.uint8).reshape(len(texts), BINS).view("<i8")
                of = rows.column(0)
                yield pa.RecordBatch.from_arrays([of.field("id"), of.field("node"), pa.array(fp), *(pa.array(parts[:, k].copy()) for k in range(len(SKETCH))), pa.array([bands(x) for x in sets], pa.list_(pa.int64()))], ["id", "node", "fp", *SKETCH, "bands"])

    return docs.select(F.struct("id", "node").alias("k"), "text").mapInArrow(run, f"id {kind}, node bigint, fp bigint, " + ", ".join(f"{c} bigint" for c in SKETCH) + ", bands array<bigint>")


def text_node(text: str) -> F.Column:
    """The 64-bit hash by which equal texts are one node; null is an empty text."""
    return F.xxhash64(F.coalesce(F.col(text).cast("string"), F.lit("")))


def verified_classes(docs: DataFrame, *, key: str = "doc_id", text: str = "text", limit: int = 6, shingle: int = 5, similarity: float = SIMILAR) -> DataFrame:
    """``key``, ``component_id``, the text's hash ``node`` and the class itself (``root``) under links that SimHash proposes and the
    shingles confirm.

    Candidates are texts whose vocabulary fingerprints are at most ``limit`` bits apart, or that share a band of their shingle
    sketches; a link needs a Jaccard similarity of ``similarity`` of their sets of ``shingle``-word shingles. Equal texts
    are one node. Rounds verify one candidate of each node outside its class so far, which joins up large families by
    few pairs; only nodes that have such a candidate go on. Once rounds find few links, the shingle sets of what is left are brought
    together by key, all are compared there, and links that join classes come back, not pairs. The comparisons inside a key
    still grow with the square of the texts that stay open in it, in blocks of at most two chunks a task.
    """
    rows = docs.select(F.col(key).alias("id"), text_node(text).alias("node"), F.col(text).cast("string").alias("text"))
    prints = written(_prints_and_sketches(rows, shingle), "fingerprints")
    nodes = written(prints.groupBy("node").agg(F.min("id").alias("first"), *(F.min(c).alias(c) for c in ("fp", *SKETCH, "bands"))), "nodes")

    def grams(batches: Iterator[pa.RecordBatch]) -> Iterator[pa.RecordBatch]:
        for b in batches:
            for rows in pieces(b):
                out = [shingle_set(t, shingle).tobytes() for t in rows.column(1).to_pylist()]
                yield pa.RecordBatch.from_arrays([rows.column(0), pa.array(out, pa.binary())], ["node", "grams"])

    def alike(batches: Iterator[pa.RecordBatch]) -> Iterator[pa.RecordBatch]:
        for b in batches:
            keep = []
            for x, y in zip(b.column(2).to_pylist(), b.column(3).to_pylist()):
                x, y = np.frombuffer(x, np.uint64), np.frombuffer(y, np.uint64)
                both = len(np.intersect1d(x, y, assume_unique=True))
                keep.append(both >= similarity * (len(x) + len(y) - both))
            yield b.select(["a", "b"]).filter(pa.array(keep, pa.bool_()))

    def verified(pairs: DataFrame) -> DataFrame:
        one = written(pairs.join(sets.select(F.col("node").alias("a"), F.col("grams").alias("x")), "a"), "half-pairs")
        return written(one.join(sets.select(F.col("node").alias("b"), F.col("grams").alias("y")), "b").select("a", "b", "x", "y").mapInArrow(alike, "a bigint, b bigint"), "links")

    def sampled(batches: Iterator[pa.RecordBatch]) -> Iterator[pa.RecordBatch]:
        for b in batches:
            out = []
            for x in b.column(1).to_pylist():
                x = np.frombuffer(x, np.uint64)
                # One level more than the text's own is asked for by texts a little larger.
                level = max(0, int(np.ceil(np.log2(max(len(x), 1) / WHOLE_SET))))
                out.append((len(x), x[(x & np.uint64((1 << level) - 1)) == 0].tobytes()))
            yield pa.RecordBatch.from_arrays([b.column(0), pa.array([n for n, _ in out], pa.int64()), pa.array([x for _, x in out], pa.binary())], ["node", "n", "grams"])

    known, edges, sets, turn = nodes.withColumn("known", F.col("node")), None, None, 0
    while True:
        pairs = written(likely_pairs(known, limit, turn), "candidates")
        open_now = written(pairs.select(F.explode(F.array("a", "b")).alias("open")).distinct(), "open-nodes")
        if sets is None:  # every node that has a candidate at all is in the first round
            wanted = written(open_now.join(nodes.select("node", "first"), F.col("node") == F.col("open")).select(F.col("node").alias("w"), "first"), "candidate-nodes")
            asked = rows.where(sieve(wanted.select("w"))("node"))
            texts = asked.join(wanted, (F.col("node") == F.col("w")) & F.col("id").eqNullSafe(F.col("first")), "left_semi")
            sets = written(texts.select("node", "text").mapInArrow(grams, "node bigint, grams binary").dropDuplicates(["node"]), "shingle-sets")
        found = verified(pairs)
        edges = found if edges is None else edges.unionByName(found)
        roots = connected_components(edges)
        # Nodes without a candidate outside their class have none later on.
        left = known.drop("known").join(open_now, F.col("node") == F.col("open"), "left_semi")
        known = written(left.join(roots, "node", "left").withColumn("known", F.coalesce("root", "node")).drop("root"), "known")
        n_pairs = pairs.count()
        if found.count() * FEW < n_pairs or not n_pairs:
            break
        turn += 1
    if n_pairs:
        samples = written(sets.join(known.select("node"), "node", "left_semi").mapInArrow(sampled, "node bigint, n bigint, grams binary"), "sets")
        sure, unsure = links_by_sets(known, samples, limit, similarity)
        roots = connected_components(edges.unionByName(sure).unionByName(verified(unsure)))
    return prints.join(_named(nodes.select("node", "first"), roots, "node"), "node").select(F.col("id").alias(key), "component_id", "node", "root")


def op3_simhash(spark: SparkSession, sf_dir: str) -> DataFrame:
    found = near_duplicate_classes(table(spark, sf_dir, "documents"))
    return found.select("doc_id", F.lpad(F.lower(F.hex("fp")), 16, "0").alias("fingerprint"), "component_id")
