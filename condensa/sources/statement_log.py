"""Statement logs: readers of common formats, a Python data source, and the sink of compressed workloads."""

from __future__ import annotations

from pyspark.sql import DataFrame, SparkSession
from pyspark.sql import functions as F
from pyspark.sql.datasource import DataSource, DataSourceReader, InputPartition

LOG = "stmt_id bigint, sql string"


def read_log(spark: SparkSession, path: str, fmt: str = "parquet") -> DataFrame:
    """``stmt_id`` and ``sql`` from Parquet, JSON lines or CSV with those columns, or from text with a statement a line."""
    if fmt == "text":
        lines = spark.read.text(path).where(F.trim("value") != "").select(F.col("value").alias("sql"))
        return lines.select(F.xxhash64("sql", F.monotonically_increasing_id()).alias("stmt_id"), "sql")
    reader = spark.read.schema(LOG)
    return reader.option("header", True).csv(path) if fmt == "csv" else reader.json(path) if fmt == "json" else reader.parquet(path).select("stmt_id", "sql")


def write_compressed(df: DataFrame, path: str, fmt: str = "parquet", partition: str | None = None) -> None:
    w = df.write.mode("overwrite").format(fmt)
    (w.partitionBy(partition) if partition else w).save(path)


class Shard(InputPartition):
    def __init__(self, first: int, stop: int):
        super().__init__((first, stop))
        self.first, self.stop = first, stop


class StatementLogReader(DataSourceReader):
    """Generated statements of a few templates, dealt to partitions by number; the same ids give the same statements."""

    TEMPLATES = (
        "SELECT SUM(l_extendedprice) FROM lineitem WHERE l_quantity < {a}",
        "SELECT o_orderpriority, COUNT(*) FROM orders WHERE o_totalprice < {b} GROUP BY o_orderpriority",
        "SELECT c_name FROM customer WHERE c_acctbal < {b} ORDER BY c_name",
        "UPDATE lineitem SET l_discount = 0 WHERE l_quantity < {a}",
    )

    def __init__(self, options):
        self.n, self.shards = int(options.get("rows", 100)), int(options.get("partitions", 4))

    def partitions(self):
        step = -(-self.n // self.shards)
        return [Shard(k, min(self.n, k + step)) for k in range(0, self.n, step)]

    def read(self, partition: Shard):
        for i in range(partition.first, partition.stop):
            yield i, self.TEMPLATES[i % len(self.TEMPLATES)].format(a=1 + i % 50, b=1000 + 37 * i)


class StatementLogSource(DataSource):
    """``spark.read.format("statement_log").option("rows", n)``."""

    @classmethod
    def name(cls) -> str:
        return "statement_log"

    def schema(self) -> str:
        return LOG

    def reader(self, schema) -> DataSourceReader:
        return StatementLogReader(self.options)
