"""The whole way from a workload to its compressed form."""

from __future__ import annotations

import time
from collections.abc import Callable
from dataclasses import dataclass, field
from functools import lru_cache

from pyspark.sql import DataFrame, SparkSession

from ..operators import pairs as pair_ops
from ..operators import search_greedy, search_medoid, search_sample
from ..operators.constraint import assign, delta_index
from ..operators.search_exact import compress_exact
from ..operators.signature import signature
from ..operators.stats import all_statistics, estimate_selectivity, with_tables
from ..operators.weights import transfer_weights
from ..sources.stage import staged
from ..sources.workloads import FIXED, from_specs, generate_workload, workload_from_events


@dataclass
class Task:
    """What a workload-driven task brings: partitions, distances (NEAR or PAIR rows), limit, how weights move. Any distance
    will do; only finite ones are listed. An estimate must err upwards: too large a distance costs compression, too
    small a one costs quality. Tasks such as histogram tuning or choosing statistics plug in here, as ``column_gap_task`` does."""

    signature: Callable[[DataFrame], DataFrame]
    distance: Callable[[DataFrame], DataFrame]
    delta: Callable[[DataFrame], float]
    transfer: str | Callable = "benefit"


def index_task(share: float = 0.10, *, s0: float = 0.1, split: bool = True, mixed_step: float | None = 0.04, transfer: str = "benefit", **distance) -> Task:
    return Task(lambda w: signature(w, "index", s0, split, mixed_step=mixed_step), lambda w: pair_ops.near(w, **distance), lambda w: delta_index(w, share), transfer)


def column_gap_task(limit: float = 1.0) -> Task:
    """A toy third task: statements over like columns stand for each other."""
    return Task(lambda w: signature(w, "index", split=False), pair_ops.jaccard_near, lambda w: limit, "add")


@dataclass
class Compressed:
    kept: DataFrame
    assignment: DataFrame
    weights: DataFrame
    delta: float
    seconds: float
    w: DataFrame
    p: DataFrame
    info: dict = field(default_factory=dict)


def compress(w: DataFrame, task: Task, search: str | Callable = "greedy", *, delta: float | None = None, transfer: str | None = None, **options) -> Compressed:
    """``w``: STATEMENT with ``tabs``. Searches: greedy, medoid, hybrid, stratified, uniform, exact, or a function (w, p, delta) -> kept."""
    began = time.monotonic()
    w = staged(task.signature(w), "statements").persist()
    p = staged(pair_ops.as_near(w, task.distance(w)), "near").persist()
    delta = task.delta(w) if delta is None else delta
    if callable(search):
        kept = search(w, p, delta)
    elif search == "greedy":
        kept = search_greedy.compress_greedy(w, p, delta, **options)
    elif search == "medoid":
        kept = search_medoid.compress_medoid(w, p, delta, **options)
    elif search == "hybrid":
        kept = search_medoid.compress_hybrid(w, p, delta, search_greedy.compress_greedy(w, p, delta), **options)
    elif search == "stratified":
        kept = search_sample.compress_stratified(w, p, delta, **options)
    elif search == "uniform":
        kept = search_sample.compress_uniform(w, p, delta, **options)
    elif search == "exact":
        ids = compress_exact(w, pair_ops.expanded(p), delta, **options).first()
        kept = w.sparkSession.createDataFrame([(int(x),) for x in ids["kept"].split(",")] if ids else [], "stmt_id bigint")
    else:
        raise ValueError(f"unknown search {search!r}")
    kept = staged(kept, "kept").persist()
    a = staged(assign(w, p, kept), "assignment")
    mode = transfer or task.transfer
    weights = transfer_weights(w, kept, a, "share", share=mode) if callable(mode) else transfer_weights(w, kept, a, mode)
    return Compressed(kept, a, staged(weights, "weights"), delta, time.monotonic() - began, w, p)


@lru_cache(maxsize=8)
def statistics(application: str, sf_dir: str) -> dict[str, list]:
    """The statistics of a folder's tables as rows, one a table or column of the schema, collected once a session."""
    return all_statistics(SparkSession.getActiveSession(), sf_dir)


def featurise(spark: SparkSession, sf_dir: str, w: DataFrame) -> DataFrame:
    """Fills missing selectivities from column statistics and adds tables, costs and touched rows."""
    known = statistics(spark.sparkContext.applicationId, sf_dir)
    return with_tables(estimate_selectivity(w, known["columns"], known["shares"]), known["tables"], known["widths"])


def fixed_workload(spark: SparkSession, sf_dir: str, specs=FIXED) -> DataFrame:
    """Literal statements with exact selectivities, ready for distances."""
    known = statistics(spark.sparkContext.applicationId, sf_dir)
    return with_tables(from_specs(spark, sf_dir, specs), known["tables"], known["widths"])


def events_workload(spark: SparkSession, sf_dir: str, profile: str = "mixed", limit: int | None = None) -> DataFrame:
    return featurise(spark, sf_dir, workload_from_events(spark, sf_dir, profile, limit))


def synthetic_workload(spark: SparkSession, sf_dir: str, n: int, **shape) -> DataFrame:
    return featurise(spark, sf_dir, generate_workload(spark, n, **shape))
