"""A training corpus in five stages, each over all that the one before kept.

Documents that the toxicity classifier rejects go; of near duplicates the one with the smallest id stays; passages
that repeat an earlier document's are cut out; documents that overlap the benchmark go; the rest is encoded.
"""

from __future__ import annotations

from pyspark.sql import DataFrame, SparkSession
from pyspark.sql import functions as F

from condensa.llm import bpe, decontamination, simhash, substring_dedup, toxicity
from condensa.llm.common import sieve, table, written


#: Spark's own bound of what a Python worker gets at once, and what the stages set it to: as much as the operators take in one piece.
BATCH, BATCH_BYTES = "spark.sql.execution.arrow.maxBytesPerBatch", 4 << 20


def _small_batches(spark: SparkSession) -> None:
    """Batches of whole texts of BATCH_BYTES, not of 10,000 rows: JVM and worker of each task hold a few of them. A stage's rows are
    computed after it has returned, so the session keeps the setting; one that is smaller stays."""
    set_to = spark._jvm.org.apache.spark.network.util.JavaUtils.byteStringAsBytes(spark.conf.get(BATCH))
    if not 0 < set_to <= BATCH_BYTES:
        spark.conf.set(BATCH, f"{BATCH_BYTES}b")


def toxicity_stage(spark: SparkSession, docs: DataFrame, sf_dir: str) -> DataFrame:
    _small_batches(spark)
    model = toxicity.fit(docs, table(spark, sf_dir, "labels"))
    return toxicity.without_toxic(docs, spark.sparkContext.broadcast(model))


#: Id and text of a row, in columns without nulls: a join and a distinct by them share one exchange.
ROW_KEY = ["id_or_blank", "nameless", "node"]


def _row_key(doc_id: str) -> list:
    return [F.coalesce(F.col(doc_id).cast("string"), F.lit("")).alias("id_or_blank"), F.col(doc_id).isNull().alias("nameless")]


def near_duplicates_stage(spark: SparkSession, docs: DataFrame, sf_dir: str) -> DataFrame:
    """Texts of 80 % equal five-word shingles form groups. Of each, the text of the smallest id stays (of a null one only where all
    are null; of the smallest hash, where texts share that id), and of rows equal in id and text one."""
    _small_batches(spark)
    classes = written(simhash.verified_classes(docs).select("doc_id", "node", "root"), "classes")
    least = F.min(F.struct(F.col("doc_id").isNull().alias("nameless"), "doc_id", "node")).alias("least")
    stays = written(classes.groupBy("root").agg(least, F.count("*").alias("n")).select("root", "n", *_row_key("least.doc_id"), F.col("least.node").alias("node")), "stays")
    # A row that is a class of its own stays where it is; only rows of larger classes are looked up.
    larger = written(classes.join(stays.where("n > 1").select("root"), "root", "left_semi").select("node").distinct(), "larger-classes")
    may = sieve(larger)
    marked = docs.select("*", *_row_key("doc_id"), simhash.text_node("text").alias("node"))
    kept = marked.where(may("node")).join(stays.select(*ROW_KEY), ROW_KEY, "left_semi").dropDuplicates(ROW_KEY)
    return marked.where(~may("node")).unionByName(kept).drop(*ROW_KEY)


def passages_stage(spark: SparkSession, docs: DataFrame, sf_dir: str) -> DataFrame:
    _small_batches(spark)
    cut = substring_dedup.remove_repeated_passages(docs)
    new = {"text": F.col("kept"), "n_chars": F.length("kept").cast("long")}
    return cut.select(*[new[c].alias(c) if c in new else F.col(f"rest.`{c}`").alias(c) for c in docs.columns])


def decontamination_stage(spark: SparkSession, docs: DataFrame, sf_dir: str) -> DataFrame:
    _small_batches(spark)
    return decontamination.without_overlaps(docs, table(spark, sf_dir, "benchmark"))


def encoding_stage(spark: SparkSession, docs: DataFrame, sf_dir: str) -> DataFrame:
    from condensa import _tokenizer_assets

    _small_batches(spark)
    coder = spark.sparkContext.broadcast(bpe.ByteBPE(bpe.read_ranks(_tokenizer_assets.path("byte_bpe_50k.tiktoken")), _tokenizer_assets.PATTERN))
    done = bpe.encode_and_decode(docs, coder)
    return done.select("doc_id", F.size("ids").cast("long").alias("n_tokens"), "ids", F.col("decoded").cast("string").alias("decoded"))


STAGES = [
    ("toxicity", toxicity_stage),
    ("near_duplicates", near_duplicates_stage),
    ("repeated_passages", passages_stage),
    ("decontamination", decontamination_stage),
    ("byte_bpe", encoding_stage),
]

#: A fitted classifier, fingerprints and min-hashes can't be stated in SQL; tests hold each stage against plain versions.
ORACLE_SQL = None


def run(spark: SparkSession, sf_dir: str) -> DataFrame:
    docs = table(spark, sf_dir, "documents")
    for name, stage in STAGES[:-1]:
        docs = written(stage(spark, docs, sf_dir), name)
    return STAGES[-1][1](spark, docs, sf_dir)
