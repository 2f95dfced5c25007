"""From raw documents to token digests, as stages that each read what the last one wrote.

Every stage takes (spark, docs, sf_dir) and works on all of docs; all but the last return its columns.
"""

from __future__ import annotations

import uuid

from relmine import _tokenizer_assets
from pyspark.sql import DataFrame, SparkSession
from pyspark.sql import functions as F

from relmine.llm import bpe, decontam, exchange, ngram_join, pii, quality

RANKS = "byte_bpe_50k.tiktoken"


def keep_good(spark: SparkSession, docs: DataFrame, sf_dir: str) -> DataFrame:
    """Documents that the quality classifier, fitted to these documents, doesn't reject."""
    return quality.score(docs, quality.fit(docs)).where("keep").select(*docs.columns)


def keep_one_of_each(spark: SparkSession, docs: DataFrame, sf_dir: str) -> DataFrame:
    """Of each group linked by five-word shingles at 80 per cent, the row with the least id; rows without an id come
    last.  Rows are told apart by id and text together (a 64-bit hash); of those equal in both one stays."""
    row, first = exchange.fresh("row", docs.columns), exchange.fresh("first", docs.columns)
    marked = docs.withColumn(row, F.xxhash64("doc_id", "text"))
    found = ngram_join.similar(marked, n=5, threshold=80, id_col=row).select(row, "component_id").distinct()
    ids = marked.select(row, F.col("doc_id").alias(first)).distinct()
    least = F.min(F.struct(F.col(first).isNull().alias("last"), F.col(first), F.col(row))).alias("least")
    kept = found.join(ids, row).groupBy("component_id").agg(least).select(f"least.{row}")
    return marked.dropDuplicates([row]).join(kept, row, "left_semi").select(*docs.columns)


def without_benchmark(spark: SparkSession, docs: DataFrame, sf_dir: str) -> DataFrame:
    """Rows that hold no benchmark passage."""
    return decontam.decontaminate(docs, spark.read.parquet(f"{sf_dir}/benchmark.parquet"))


def with_surrogates(spark: SparkSession, docs: DataFrame, sf_dir: str) -> DataFrame:
    """Personal data replaced; n_chars, where docs has it, is that of the new text."""
    new = pii.pseudonymise(docs)
    if "n_chars" in docs.columns:
        new = new.withColumn("n_chars", F.char_length("text").cast(docs.schema["n_chars"].dataType))
    return new.select(*docs.columns)


def tokens(spark: SparkSession, docs: DataFrame, sf_dir: str) -> DataFrame:
    """Token count and digests of the ids and of the bytes they decode to."""
    path, pattern = _tokenizer_assets.path(RANKS), _tokenizer_assets.PATTERN
    return bpe.digests(bpe.encode(docs, path, pattern), path, pattern)


STAGES = [
    ("quality classifier", keep_good),
    ("n-gram Jaccard join", keep_one_of_each),
    ("benchmark decontamination", without_benchmark),
    ("PII", with_surrogates),
    ("byte-level BPE", tokens),
]
#: Scores, latent vectors and merges can't be told in SQL; tests hold the stages against plain versions.
ORACLE_SQL = None


def run(spark: SparkSession, sf_dir: str) -> DataFrame:
    """All stages; each but the last is written as Parquet to the shared checkpoint folder and read again."""
    exchange.ensure_checkpoint_dir(spark)
    root = f"{spark.sparkContext._jsc.sc().getCheckpointDir().get()}/pipeline-{uuid.uuid4().hex}"
    docs = spark.read.parquet(f"{sf_dir}/documents.parquet")
    for i, (_, stage) in enumerate(STAGES[:-1]):
        stage(spark, docs, sf_dir).write.parquet(f"{root}/{i}")
        docs = spark.read.parquet(f"{root}/{i}")
    return STAGES[-1][1](spark, docs, sf_dir)
