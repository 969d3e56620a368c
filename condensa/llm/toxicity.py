"""Toxicity by weak supervision: many voters, a generative label model, a linear classifier on its posteriors.

Voters are words and word beginnings (a fixed starting lexicon, and those that a bounded sample of labelled rows
supports) and a few patterns. The label model estimates, by expectation maximisation over labelled and unlabelled
texts, how often each voter fires on either class; the human mark is one more voter, of high but not perfect accuracy,
that abstains on unlabelled texts. How far voters fire together beyond what the class explains is estimated in the same rounds, and
such voters share their weight. The classifier is a logistic regression on voters and hit counts, fitted to the posteriors of all these
texts, and scores every whole text.

Bounds: ``fit_rows`` labelled and ``unlabelled_rows`` other rows are used to fit (by a hash of their id), and ``voters`` kept of
all word beginnings that are precise on the labelled ones. What lies beyond ``voters`` adds fewer marked rows than any that is kept.
Scoring has no bounds.

Defined results: a null text is an empty one; a null mark or one other than 0 and 1 isn't used; without both classes
among the rows to fit, the starting lexicon and patterns vote with their starting rates; every row of the documents
gives one row.
"""

from __future__ import annotations

import re
from collections.abc import Iterator
from dataclasses import dataclass

import numpy as np
import pyarrow as pa
from pyspark.sql import DataFrame, SparkSession
from pyspark.sql import functions as F

from .bpe import pieces
from .common import table, written

#: Common insults and threats, whole words ("$") or beginnings.
LEXICON = (
    "idiot", "moron", "stupid", "dumb$", "loser", "pathetic", "worthless", "scum", "trash$", "garbage$", "disgusting", "clown", "imbecile", "bastard", "bitch", "asshole",
    "fuck", "shit", "crap$", "jerk$", "freak$", "ugly$", "filthy", "hate$", "kill$", "retard", "whore", "slut", "dummkopf", "arschloch", "scheiß", "hurensohn", "wichser",
    "blöd", "abschaum", "connard", "salope", "merde", "crétin", "imbécile", "débile", "ordure", "imbécil", "estúpid", "mierda", "puta", "cabrón", "gilipollas", "basura", "escoria",
)
#: Patterns that vote.
PATTERNS = {
    "second person insult": r"\b(?:you|u|your|ur)\s+(?:are|r|re)\s+(?:an?\s+|so\s+|such\s+an?\s+)?(?:idiot|moron|stupid|loser|dumb|pathetic|worthless|trash|disgusting)",
    "threat": r"\b(?:kill yourself|go die|shut up|i will kill|i'll kill|hope you die|drop dead)\b",
    "masked word": r"\b[a-z]+[*@#$]{2,}[a-z]*\b",
    "bang run": r"!{3,}",
}
WORD = re.compile(r"[^\W\d_]+")
SHORTEST, LONGEST = 3, 9
#: A voter is in so many marked rows, is so precise were both classes of one size, and so great a part of its rows is marked.
LEAST, PRECISION, PART = 3, 0.75, 0.3


def beginnings(words, known) -> dict[str, int]:
    """Known beginnings, and whole words with "$", with the number of distinct words that have them."""
    heads, found = known.heads, {}
    for w in words:
        if w[:SHORTEST] in heads:
            for k in range(SHORTEST, min(len(w), LONGEST) + 1):
                if (b := w[:k]) in known.names:
                    found[b] = found.get(b, 0) + 1
            if (b := w + "$") in known.names:
                found[b] = found.get(b, 0) + 1
    return found


class Known:
    def __init__(self, names):
        self.names = {n: k for k, n in enumerate(names)}
        self.heads = {n[:SHORTEST] for n in names}


@dataclass
class Model:
    """Weights of a fitted classifier over ``names`` (beginnings), patterns and counts."""

    names: list[str]
    weights: np.ndarray
    bias: float

    def __post_init__(self):
        self.known = Known(self.names)
        self.patterns = [re.compile(p) for p in PATTERNS.values()]

    def __getstate__(self):
        return self.names, self.weights, self.bias

    def __setstate__(self, state):
        self.names, self.weights, self.bias = state
        self.__post_init__()

    def features(self, text: str) -> np.ndarray:
        return features(text, self.known, self.patterns)

    def score(self, text: str) -> float:
        z = float(self.features(text) @ self.weights + self.bias)
        return float(1 / (1 + np.exp(-min(30.0, max(-30.0, z)))))


def features(text: str, known: Known, patterns) -> np.ndarray:
    """Voters that fire (beginnings, then patterns), and two counts: distinct voters and their words, both damped."""
    low = text.lower()
    x = np.zeros(len(known.names) + len(patterns) + 2)
    hits = beginnings(set(WORD.findall(low)), known)
    for b in hits:
        x[known.names[b]] = 1
    n = len(known.names)
    for k, p in enumerate(patterns):
        x[n + k] = p.search(low) is not None
    x[-2], x[-1] = np.log1p(len(hits)), np.log1p(sum(hits.values()))
    return x


def label_model(fires: np.ndarray, marks: np.ndarray, prior: float, rounds: int = 25) -> np.ndarray:
    """Posterior of the positive class for each row, from voters that fire (rows x voters) and the human marks (-1: none)."""
    human = marks >= 0
    post = np.where(human, np.where(marks == 1, 0.95, 0.05), prior)
    weigh = human.astype(float)  # the first rates are the labelled rows'; then all rows count
    share = np.ones(fires.shape[1])
    for k in range(rounds):
        one, none = post * weigh, (1 - post) * weigh
        p1, p0 = (one @ fires + 0.5) / (one.sum() + 1), (none @ fires + 0.5) / (none.sum() + 1)
        hit = np.clip((post * (marks == 1)).sum() / max(post[human].sum(), 1e-9), 0.6, 0.99)
        miss = np.clip(((1 - post) * (marks == 0)).sum() / max((1 - post)[human].sum(), 1e-9), 0.6, 0.995)
        if k in (1, 3, 6):
            share = 1 / together(fires, post, p1, p0).sum(1)
        on, off = np.log(p1 / p0) * share, np.log((1 - p1) / (1 - p0)) * share
        mark = np.where(marks == 1, np.log(hit / (1 - miss)), np.where(marks == 0, np.log((1 - hit) / miss), 0.0))
        z = np.log(prior / (1 - prior)) + fires @ (on - off) + off.sum() + mark
        new = 1 / (1 + np.exp(-np.clip(z, -30, 30)))
        if k > 6 and np.abs(new - post).max() < 1e-4:
            return new
        post, weigh = new, np.ones(len(post))
    return post


def together(fires: np.ndarray, post: np.ndarray, p1: np.ndarray, p0: np.ndarray, least: float = 0.3) -> np.ndarray:
    """Correlations of voters within the classes: of what is left of their votes once the class is taken out. Those under ``least`` are none."""
    left = fires - np.outer(post, p1) - np.outer(1 - post, p0)
    spread = np.sqrt((left**2).sum(0)) + 1e-9
    found = np.clip((left.T @ left) / np.outer(spread, spread), 0, 1)
    np.fill_diagonal(found, 1)
    return np.where(found > least, found, 0)


def logistic(x: np.ndarray, y: np.ndarray, penalty: float = 1.0, rounds: int = 30) -> tuple[np.ndarray, float]:
    """Ridge logistic regression on soft labels by Newton steps."""
    a = np.hstack([x, np.ones((len(x), 1))])
    w = np.zeros(a.shape[1])
    ridge = np.full(a.shape[1], penalty)
    ridge[-1] = 1e-3
    for _ in range(rounds):
        p = 1 / (1 + np.exp(-np.clip(a @ w, -30, 30)))
        step = np.linalg.solve((a * (p * (1 - p))[:, None]).T @ a + np.diag(ridge), a.T @ (y - p) - ridge * w)
        w += step
        if np.abs(step).max() < 1e-6:
            break
    return w[:-1], float(w[-1])


def choose(marks: np.ndarray, row: np.ndarray, hit: np.ndarray, names: list[str], voters: int, least: int = LEAST, precision: float = PRECISION) -> list[int]:
    """Greedy cover: the precise beginning that adds most marked rows, the longest of equals, until none adds ``least``.

    ``marks``: of each row; (``row``, ``hit``): the beginnings that a row has."""
    n = np.bincount(hit, minlength=len(names)).astype(float)
    marked = np.bincount(hit[marks[row] == 1], minlength=len(names)).astype(float)
    base = min(max(float(marks.mean()), 1e-9), 1 - 1e-9)
    odds = marked / base / np.maximum(marked / base + (n - marked) / (1 - base), 1e-9)
    good = (marked >= least) & (odds >= precision) & (marked >= PART * n)
    keep = good[hit] & (marks[row] == 1)
    row, hit = row[keep], hit[keep]
    lengths = np.array([len(x) for x in names])
    times, chosen = np.zeros(len(marks), np.int64), []
    while good.any() and len(chosen) < voters:
        # A row counts until three voters have it, so that one voter's slip doesn't decide.
        worth = np.where(times[row] < 3, 1 / (1 + times[row]), 0.0)
        gain = np.where(good, np.round(np.bincount(hit, worth, len(names)), 6), -1)
        best = max(np.flatnonzero(gain == gain.max()).tolist(), key=lambda h: (lengths[h], names[h]))
        if gain[best] < least / 2:
            break
        times[row[hit == best]] += 1
        good[best] = False
        chosen.append(best)
    return chosen


def fit(docs: DataFrame, labels: DataFrame, *, fit_rows: int = 16_000, unlabelled_rows: int = 8_000, voters: int = 150) -> Model:
    """Fit on rows whose crc32(doc_id as text) mod 5 isn't 0. ``labels``: doc_id, toxic."""
    learned = F.crc32(F.col("doc_id").cast("string")) % 5 != 0
    learn = labels.where(F.col("toxic").isin(0, 1) & learned).groupBy("doc_id").agg(F.max("toxic").alias("toxic"))
    picked = learn.orderBy(F.xxhash64("doc_id"), "doc_id").limit(fit_rows)
    sample = written(docs.select("doc_id", "text").where(F.col("text").isNotNull()).join(F.broadcast(picked), "doc_id"), "toxicity-sample")
    words = F.filter(F.array_distinct(F.expr(r"regexp_extract_all(lower(text), '\\p{L}+', 0)")), lambda w: F.length(w) >= SHORTEST)
    begun = F.array_distinct(F.flatten(F.transform(words, lambda w: F.concat(
        F.transform(F.sequence(F.lit(SHORTEST), F.least(F.length(w), F.lit(LONGEST))), lambda k: F.substring(w, F.lit(1), k)), F.array(F.concat(w, F.lit("$")))))))
    base = min(max(float(sample.agg(F.avg("toxic")).first()[0] or 0), 1e-9), 1 - 1e-9)
    counts = sample.select("toxic", F.explode(begun).alias("b")).groupBy("b").agg(F.sum("toxic").alias("marked"), F.count("*").alias("n"))
    precise = (F.col("marked") / base >= PRECISION * (F.col("marked") / base + (F.col("n") - F.col("marked")) / (1 - base))) & (F.col("marked") >= PART * F.col("n"))
    found = counts.where((F.col("marked") >= LEAST) & precise).select("b").toArrow()
    names = list(dict.fromkeys([*LEXICON, *sorted(found.column("b").to_pylist())]))
    known = Known(names)

    def hits(batches: Iterator[pa.RecordBatch]) -> Iterator[pa.RecordBatch]:
        for b in batches:
            got = [np.array(sorted(known.names[x] for x in beginnings(set(WORD.findall(t.lower())), known)), np.int32).tobytes() for t in b.column(0).to_pylist()]
            yield pa.RecordBatch.from_arrays([b.column(1), pa.array(got, pa.binary())], ["toxic", "hits"])

    ordered = sample.select("doc_id", "text", F.col("toxic").cast("int").alias("toxic")).repartition(8, "doc_id").sortWithinPartitions("doc_id", "text").select("text", "toxic")
    got = ordered.mapInArrow(hits, "toxic int, hits binary").toArrow()  # at most fit_rows rows of four bytes a hit
    marks = got.column("toxic").to_numpy().astype(np.int64)
    packed = [np.frombuffer(x.as_py(), np.int32) for x in got.column("hits")]
    row = np.repeat(np.arange(len(packed)), [len(x) for x in packed])
    both = set(marks.tolist()) == {0, 1}
    kept = [names[h] for h in choose(marks, row, np.concatenate(packed).astype(np.int64), names, voters)] if both else []
    del got, packed, row
    model = Model(list(dict.fromkeys([*LEXICON, *kept])), np.zeros(0), 0.0)
    n = len(model.names) + len(PATTERNS)
    if not both:
        model.weights, model.bias = np.concatenate([np.full(n, 0.5), [2.0, 0.0]]), -3.0
        return model

    spare = docs.select("doc_id").where(learned).join(labels.select("doc_id"), "doc_id", "left_anti").distinct().orderBy(F.xxhash64("doc_id"), "doc_id").limit(unlabelled_rows)
    plain = docs.select("doc_id", "text").where(F.col("text").isNotNull()).join(F.broadcast(spare), "doc_id").withColumn("toxic", F.lit(-1))
    rest = written(plain, "toxicity-unlabelled").repartition(8, "doc_id").sortWithinPartitions("doc_id", "text").select("text", "toxic")

    def vectors(batches: Iterator[pa.RecordBatch]) -> Iterator[pa.RecordBatch]:
        for b in batches:
            yield pa.RecordBatch.from_arrays([b.column(1), pa.array([model.features(t).astype(np.float32).tobytes() for t in b.column(0).to_pylist()], pa.binary())], ["toxic", "x"])

    prior = float(np.clip(marks.mean(), 0.01, 0.5))
    marks, x = [], []
    for rows in (ordered, rest):
        got = rows.mapInArrow(vectors, "toxic int, x binary").toArrow()
        marks.append(got.column("toxic").to_numpy().astype(np.int64))
        x.append(np.frombuffer(b"".join(v.as_py() for v in got.column("x")), np.float32).reshape(len(marks[-1]), n + 2))
        del got
    marks, x = np.concatenate(marks), np.concatenate(x).astype(np.float64)
    post = label_model(x[:, :n], marks, prior)
    model.weights, model.bias = logistic(x, post)
    return model


def score(docs: DataFrame, model, *, key: str = "doc_id", text: str = "text") -> DataFrame:
    """``key`` and ``score`` of every row; ``model`` broadcasts a Model, bounded by its number of voters."""

    def run(batches: Iterator[pa.RecordBatch]) -> Iterator[pa.RecordBatch]:
        of = model.value.score
        for b in batches:
            for rows in pieces(b):
                yield pa.RecordBatch.from_arrays([rows.column(0), pa.array([of(t or "") for t in rows.column(1).to_pylist()], pa.float64())], ["key", "score"])

    kind = docs.schema[key].dataType.simpleString()
    return docs.select(F.col(key).alias("key"), F.col(text).cast("string").alias("text")).mapInArrow(run, f"key {kind}, score double").withColumnRenamed("key", key)


def without_toxic(docs: DataFrame, model, *, text: str = "text", most: float = 0.5) -> DataFrame:
    """The rows, with all their columns, whose score is under ``most``."""
    at = docs.columns.index(text)

    def run(batches: Iterator[pa.RecordBatch]) -> Iterator[pa.RecordBatch]:
        of = model.value.score
        for b in batches:
            for rows in pieces(b):
                yield rows.filter(pa.array([of(t or "") < most for t in rows.column(at).to_pylist()], pa.bool_()))

    return docs.mapInArrow(run, docs.schema)


def op10_toxicity(spark: SparkSession, sf_dir: str) -> DataFrame:
    docs = table(spark, sf_dir, "documents")
    model = spark.sparkContext.broadcast(fit(docs, table(spark, sf_dir, "labels")))
    held = F.coalesce(F.crc32(F.col("doc_id").cast("string")) % 5 == 0, F.lit(False))
    return score(docs, model).select("doc_id", held.alias("held_out"), "score", (F.col("score") >= 0.5).cast("int").alias("predicted"))
