"""A corpus pipeline: language ID, exact and near-duplicates, personal data, packing.

Every stage takes (spark, docs, sf_dir) and works on all rows that its predecessor kept. All but the last
return the columns of documents. A null text has no language and leaves at the first stage.
"""

from __future__ import annotations

import uuid

from pyspark.sql import DataFrame, SparkSession
from pyspark.sql import functions as F

from sortruns.llm.common import by_ids, ensure_checkpoint_dir, materialize
from sortruns.llm.exactdup import exact_groups
from sortruns.llm.langid import language, learn
from sortruns.llm.minhash import near_groups
from sortruns.llm.packing import pack
from sortruns.llm.pii import anonymise, session_key
from sortruns.operators.merge import with_pos


def language_id(spark: SparkSession, docs: DataFrame, sf_dir: str) -> DataFrame:
    """Documents without a language go: those whose text is null or has no letter."""
    references = learn(spark.read.parquet(f"{sf_dir}/documents.parquet"))
    return docs.where(language("text", references)["lang"] != "und")


def _free(docs: DataFrame) -> str:
    """A name that no column has."""
    return "_" * (1 + max(map(len, docs.columns)))


def _staying(docs: DataFrame, judge, least: bool = False) -> DataFrame:
    """The rows of docs that judge(docs) keeps, each by its own decision.

    Where an id is null or repeats, rows are judged by their position in the order of ids, texts breaking
    ties; a row with an id stays before one without. `least` tells that judge keeps the least id of a group.
    """
    ensure_checkpoint_dir(docs.sparkSession)
    doubtful = docs.groupBy("doc_id").agg(F.count(F.lit(1)).alias("n")).where("n > 1 OR doc_id IS NULL")
    row = _free(docs)
    rows = docs.withColumn(row, F.col("doc_id"))
    if not doubtful.isEmpty():
        named = F.col("doc_id").isNull() if least else F.col("doc_id").isNotNull()
        order = F.struct(named.alias("named"), F.col("doc_id").alias("doc_id"))
        whole = docs.select(F.struct(*docs.columns).alias("__doc"), order.alias("key"), F.sha2(F.coalesce("text", F.lit("")).cast("binary"), 256).alias("arrival"))
        rows = materialize(with_pos(whole).select("__doc.*", F.col("pos").cast("long").alias(row)))
    judged = judge(rows.select(F.col(row).alias("doc_id"), "text"))
    gone = materialize(judged.where(~F.col("kept")).select(F.col("doc_id").alias(row)))
    return by_ids(rows, gone, key=row, keep=False).select(docs.columns)


def exact_dedup(spark: SparkSession, docs: DataFrame, sf_dir: str) -> DataFrame:
    """Of equal texts the row with the largest doc_id stays."""
    return _staying(docs, exact_groups)


def near_dedup(spark: SparkSession, docs: DataFrame, sf_dir: str) -> DataFrame:
    """Of documents linked by a similarity of 0.8 over five-word shingles the least doc_id stays."""
    return _staying(docs, lambda rows: near_groups(rows, size=5, percent=80), least=True)


def pii(spark: SparkSession, docs: DataFrame, sf_dir: str) -> DataFrame:
    """Personal data become pseudonyms; n_chars follows the new text."""
    return anonymise(docs, key=session_key(spark), found=_free(docs)).withColumn("n_chars", F.length("text").cast("long")).select(docs.columns)


def packing(spark: SparkSession, docs: DataFrame, sf_dir: str) -> DataFrame:
    """Sequences of at most 1024 tokens."""
    return pack(docs)


STAGES = [("language_id", language_id), ("exact_dedup", exact_dedup), ("minhash_dedup", near_dedup), ("pii", pii), ("packing", packing)]


def _delete(spark: SparkSession, folder: str) -> None:
    path = spark._jvm.org.apache.hadoop.fs.Path(folder)
    path.getFileSystem(spark._jsc.hadoopConfiguration()).delete(path, True)


def run(spark: SparkSession, sf_dir: str) -> DataFrame:
    """The rows of the last stage, whose folder stays for as long as they are needed; the folders before it go."""
    docs = spark.read.parquet(f"{sf_dir}/documents.parquet")
    folder = f"{ensure_checkpoint_dir(spark)}/pipeline-{uuid.uuid4().hex}"
    before = None
    for name, stage in STAGES:
        stage(spark, docs, sf_dir).write.parquet(f"{folder}/{name}")
        docs = spark.read.parquet(f"{folder}/{name}")
        if before:
            _delete(spark, before)
        before = f"{folder}/{name}"
    return docs


#: No SQL can express the automata or the tokenizer; tests hold the stages against brute force.
ORACLE_SQL = None
