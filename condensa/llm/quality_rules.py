"""Quality rules: a decision list learned by sequential covering, emitted as Spark conditional expressions.

Everything on the path is DataFrame expressions. ``text_statistics`` reads each text once; ``fit_rules``
grows conjunctions of thresholds on numeric statistics of labelled rows, prunes them on a held-out fold and
returns a :class:`DecisionList`, whose ``verdict()`` is one nested CASE expression.

Defined results: a null text counts as an empty one (all statistics 0); a null or missing label leaves a row out
of the fit; with no labelled rows, or none of either class, the list is empty and keeps everything that the base
rule keeps; repeated doc_ids are separate rows of the result, and in the fit they weigh as often as they occur.
"""

from __future__ import annotations

from dataclasses import dataclass, field
from math import log2

from pyspark.sql import Column, DataFrame, SparkSession
from pyspark.sql import functions as F

from .common import table, words_of, written

WINDOW = 5

#: Statistics that rules may test, each a ratio or length that does not depend on the language.
FEATURES = ("n_words", "mean_word_chars", "symbol_ratio", "dup_line_ratio", "repeat_ratio", "upper_ratio", "bang_ratio", "digit_ratio")


def text_statistics(docs: DataFrame) -> DataFrame:
    """doc_id, the word counts of the contract, and ``FEATURES``."""
    text = F.coalesce(F.col("text"), F.lit(""))
    chars_left = lambda keep: F.length(F.regexp_replace(text, f"[^{keep}]+", "")).cast("long")
    read = docs.select(
        "doc_id",
        words_of(text).alias("words"),
        F.filter(F.split(text, "\n", -1), lambda line: line.rlike(r"[^\x20\x09-\x0D]")).alias("lines"),
        chars_left(r"#*$%&|<>").alias("n_symbols"),
        chars_left("A-Z").alias("n_upper"),
        chars_left("!?").alias("n_bang"),
        chars_left("0-9").alias("n_digit"),
    )
    counted = read.select(
        "doc_id", "n_symbols", "n_upper", "n_bang", "n_digit",
        F.size("words").cast("long").alias("n_words"),
        F.length(F.array_join("words", "")).cast("long").alias("word_chars"),
        F.size("lines").cast("long").alias("n_lines"),
        (F.size("lines") - F.size(F.array_distinct("lines"))).cast("long").alias("n_dup_lines"),
        F.when(F.size("words") >= WINDOW, F.transform(
            F.sequence(F.lit(0), F.size("words") - WINDOW),
            lambda i: F.xxhash64(*[F.get("words", i + k) for k in range(WINDOW)]),
        )).otherwise(F.array().cast("array<bigint>")).alias("windows"),
    )
    # Only texts with some repeated window pay for the sort that finds where the repeats start.
    ordered = counted.withColumn("sorted", F.when(
        F.size(F.array_distinct("windows")) < F.size("windows"),
        F.sort_array(F.transform("windows", lambda h, i: F.struct(h.alias("h"), i.alias("i")))),
    )).drop("windows")
    starts = ordered.withColumn("starts", F.sort_array(F.transform(
        F.filter("sorted", lambda x, k: F.coalesce(x["h"] == F.get("sorted", k - 1)["h"], F.lit(False)) | F.coalesce(x["h"] == F.get("sorted", k + 1)["h"], F.lit(False))),
        lambda x: x["i"],
    ))).drop("sorted")
    covered = F.aggregate(
        F.transform("starts", lambda p, k: F.least(F.lit(WINDOW), F.coalesce(F.get("starts", k + 1) - p, F.lit(WINDOW)))),
        F.lit(0), lambda total, x: total + x,
    )
    per = lambda a, b: F.when(F.col(b) > 0, F.col(a) / F.col(b)).otherwise(F.lit(0.0))
    return starts.withColumn("n_repeat_words", F.coalesce(covered, F.lit(0)).cast("long")).select(
        "doc_id", "n_words", "word_chars", "n_symbols", "n_dup_lines", "n_repeat_words",
        per("word_chars", "n_words").alias("mean_word_chars"),
        per("n_symbols", "word_chars").alias("symbol_ratio"),
        per("n_dup_lines", "n_lines").alias("dup_line_ratio"),
        per("n_repeat_words", "n_words").alias("repeat_ratio"),
        per("n_upper", "word_chars").alias("upper_ratio"),
        per("n_bang", "word_chars").alias("bang_ratio"),
        per("n_digit", "word_chars").alias("digit_ratio"),
    )


def base_failed() -> Column:
    return (F.col("n_words") < 10) | (100 * F.col("n_repeat_words") > 20 * F.col("n_words"))


@dataclass(frozen=True)
class Condition:
    feature: str
    above: bool
    bound: float

    def column(self) -> Column:
        return F.col(self.feature) > self.bound if self.above else F.col(self.feature) <= self.bound

    def __str__(self) -> str:
        return f"{self.feature} {'>' if self.above else '<='} {self.bound:g}"


@dataclass(frozen=True)
class Rule:
    """A conjunction that rejects, with its figures on the rows that pruned it."""

    conditions: tuple[Condition, ...]
    hits: int
    misses: int

    def column(self) -> Column:
        out = F.lit(True)
        for c in self.conditions:
            out = out & c.column()
        return out

    def __str__(self) -> str:
        return " AND ".join(map(str, self.conditions))


@dataclass(frozen=True)
class DecisionList:
    rules: tuple[Rule, ...] = field(default_factory=tuple)

    def verdict(self) -> Column:
        """True where no rule, tried in order, rejects."""
        if not self.rules:
            return F.lit(True)
        case = F.when(self.rules[0].column(), False)
        for rule in self.rules[1:]:
            case = case.when(rule.column(), False)
        return case.otherwise(True)

    def rule_number(self) -> Column:
        """1-based number of the first rule that fires, else null."""
        if not self.rules:
            return F.lit(None).cast("int")
        case = F.when(self.rules[0].column(), 1)
        for n, rule in enumerate(self.rules[1:], 2):
            case = case.when(rule.column(), n)
        return case


def fit_rules(labelled: DataFrame, features=FEATURES, *, bins: int = 32, max_rules: int = 8, max_conditions: int = 4, min_support: int = 5, min_precision: float = 0.8) -> DecisionList:
    """Learn to reject rows with ``bad`` = 1. ``labelled``: doc_id, bad and the feature columns.

    Each growing step is one grouped count of (feature, bin) over the rows that the conjunction still covers, so
    the driver sees at most ``len(features) * (bins + 1)`` rows whatever the input size. One row in three, by a
    hash of its id, is kept out of growing and decides how much of a conjunction stays.
    """
    bounds = labelled.agg(*[F.percentile_approx(f, [k / bins for k in range(1, bins)], 2000).alias(f) for f in features]).first()
    cuts = {f: sorted(set(bounds[f] or [])) for f in features}
    binned = written(labelled.where(F.col("bad").isNotNull()).select(
        F.col("bad").cast("int").alias("bad"),
        (F.pmod(F.xxhash64("doc_id"), F.lit(3)) == 0).alias("holdout"),
        *features,
        F.array(*[_bin(f, cuts[f]) for f in features]).alias("at"),
    ), "rule-statistics")
    rules: list[Rule] = []
    while len(rules) < max_rules:
        left = binned
        for rule in rules:
            left = left.where(~rule.column())
        grown = _grow(left.where("not holdout"), features, cuts, max_conditions, min_support)
        rule = grown and _prune(left.where("holdout"), grown)
        if not rule or rule.hits < min_support or rule.hits < min_precision * (rule.hits + rule.misses):
            break
        rules.append(rule)
    return DecisionList(tuple(rules))


def _bin(feature: str, cuts: list[float]) -> Column:
    """Number of cuts below the value."""
    return F.size(F.filter(F.array(*map(F.lit, map(float, cuts))), lambda c: c < F.col(feature))) if cuts else F.lit(0)


def _grow(rows: DataFrame, features, cuts, max_conditions: int, min_support: int) -> list[Condition]:
    chosen: list[Condition] = []
    covered = rows
    while len(chosen) < max_conditions:
        counts = covered.select("bad", F.posexplode("at").alias("feature", "bin")).groupBy("feature", "bin").agg(F.sum("bad").alias("bad"), F.count("*").alias("n")).collect()
        per: dict[str, dict[int, tuple[int, int]]] = {f: {} for f in features}
        for r in counts:
            per[features[r["feature"]]][r["bin"]] = (r["bad"], r["n"] - r["bad"])
        p0, n0 = (sum(x[k] for x in per[features[0]].values()) for k in (0, 1))
        if p0 < min_support or not n0:
            break
        best = max(_candidates(per, cuts, p0, n0, min_support), key=lambda x: x[0], default=(0, None))
        if best[0] <= 1e-9:
            break
        chosen.append(best[1])
        covered = covered.where(best[1].column())
    return chosen


def _candidates(per, cuts, p0: int, n0: int, min_support: int):
    """(information gain, condition) of each threshold in either direction."""
    start = log2(p0 / (p0 + n0))
    for f, at in per.items():
        p = n = 0
        for k, bound in enumerate(cuts[f]):
            p, n = p + at.get(k, (0, 0))[0], n + at.get(k, (0, 0))[1]
            for above, hits, misses in ((False, p, n), (True, p0 - p, n0 - n)):
                if hits >= min_support and hits + misses < p0 + n0:
                    yield hits * (log2(hits / (hits + misses)) - start), Condition(f, above, float(bound))


def _prune(rows: DataFrame, grown: list[Condition]) -> Rule:
    """The prefix of the conjunction with the best (hits - misses) / (hits + misses) on the held-out fold."""
    sums, so_far = [], F.lit(True)
    for k, c in enumerate(grown):
        so_far = so_far & c.column()
        sums += [F.coalesce(F.sum(F.when(so_far, F.col("bad"))), F.lit(0)).alias(f"p{k}"), F.coalesce(F.sum(F.when(so_far, 1 - F.col("bad"))), F.lit(0)).alias(f"n{k}")]
    got = rows.agg(*sums).first()
    worth = lambda k: (got[f"p{k}"] - got[f"n{k}"]) / max(1, got[f"p{k}"] + got[f"n{k}"])
    k = max(range(len(grown)), key=lambda k: (round(worth(k), 6), -k))
    return Rule(tuple(grown[: k + 1]), got[f"p{k}"], got[f"n{k}"])


def learn_and_apply(docs: DataFrame, labels: DataFrame, **options) -> tuple[DataFrame, DecisionList]:
    """Statistics with ``base_failed``, ``rule`` (number of the rule that fired) and ``kept``, and the list itself."""
    stats = written(text_statistics(docs), "text-statistics")
    marks = labels.where(F.col("quality").isNotNull()).groupBy("doc_id").agg(F.min("quality").alias("quality"))
    rules = fit_rules(stats.join(marks, "doc_id").withColumn("bad", (F.col("quality") == 0).cast("int")), **options)
    judged = stats.withColumn("base_failed", base_failed()).withColumn("rule", rules.rule_number())
    return judged.withColumn("kept", ~F.col("base_failed") & rules.verdict()), rules


def op1_quality_rules(spark: SparkSession, sf_dir: str) -> DataFrame:
    judged, _ = learn_and_apply(table(spark, sf_dir, "documents"), table(spark, sf_dir, "labels"))
    return judged.select("doc_id", "n_words", "word_chars", "n_symbols", "n_dup_lines", "n_repeat_words", "base_failed", "kept", "rule")
