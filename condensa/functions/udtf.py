"""The greedy search of one signature as a table function for SQL."""

from __future__ import annotations

from pyspark.sql import SparkSession
from pyspark.sql.functions import udtf

from ..operators.search_greedy import trace_of


@udtf(returnType="sig_id bigint, step int, stmt_id bigint, d_min double, total_after double")
class CompressWorkload:
    """Rows (sig_id, src, dst, d, weight) of one signature, as TABLE(...) PARTITION BY sig_id, and a limit of its own: the statements
    that greedy search drops, in order. The limit over all signatures needs the DataFrame search."""

    def __init__(self):
        self.arcs, self.weights, self.sig, self.delta = [], {}, None, float("inf")

    def eval(self, row, delta: float):
        self.sig, self.delta = row["sig_id"], float(delta)
        self.arcs.append((row["src"], row["dst"], row["d"]))
        self.weights[row["src"]] = row["weight"]

    def terminate(self):
        total = 0.0
        for k, (stmt, d, after) in enumerate(trace_of(sorted(self.weights), self.weights, self.arcs, (), self.delta)):
            if d + total >= self.delta or after >= self.delta:
                break
            total = after
            yield self.sig, k, stmt, d, after


def register_all(spark: SparkSession) -> None:
    from ..sources.statement_log import StatementLogSource

    spark.udtf.register("compress_workload", CompressWorkload)
    spark.dataSource.register(StatementLogSource)
