"""A corpus pipeline: five stages over ``documents``, each written and read again.

Every stage takes all that its predecessor kept.  The first four return the
columns of ``documents``; the last returns the coded documents.  A stage's table
is deleted once the next one is written.
"""

from __future__ import annotations

import uuid

from pyspark.sql import DataFrame, SparkSession
from pyspark.sql import functions as F

from rulestep.llm import bpe, decontaminate, language_id, line_dedup, ngram_join
from rulestep.llm.common import free_names, shared_folder, table

#: A text stays if some language claims it: a one-versus-rest score of 0.5 is the border of a class,
#: short and noisy texts of a language lie a little below it.
LEAST_SCORE = 0.3
#: A score alone does not reject what resembles no language: so much of a text must be known to the one that claims it.
LEAST_KNOWN = 0.5
WIDTH, PERCENT = 5, 80

#: The rows of run() depend on a trained classifier, which SQL cannot express.
ORACLE_SQL = None


def known_language(spark: SparkSession, docs: DataFrame, sf_dir: str) -> DataFrame:
    """Documents in a language the classifier knows; texts without letters, unclaimed texts and texts mostly unknown to their language go."""
    model = language_id.fit(docs)
    own = docs.columns
    # result columns of the classifier replace columns of the same name, which therefore travel under another
    away = dict(zip(("lang_pred", "score"), free_names(docs, "_lang_pred", "_score")))
    moved = docs.withColumnsRenamed({k: v for k, v in away.items() if k in own})
    (known,) = free_names(moved, "_known")
    judged = language_id.identify(moved, model, known_col=known)
    kept = judged.where((F.col("lang_pred") != "und") & (F.col("score") >= LEAST_SCORE) & (F.col(known) >= LEAST_KNOWN))
    return kept.select(*[F.col(away[c]).alias(c) if c in away else F.col(c) for c in own])


def without_shared_lines(spark: SparkSession, docs: DataFrame, sf_dir: str) -> DataFrame:
    """Texts without lines that many documents share; a document that had text and keeps none goes."""
    (had,) = free_names(docs, "_had")
    kept = line_dedup.dedup_lines(docs.withColumn(had, F.length(F.trim(F.coalesce("text", F.lit("")))) > 0))
    left = kept.where(~F.col(had) | (F.col("n_dropped") == 0) | F.col("kept_text").rlike(r"\S"))
    changed = F.col("n_dropped") > 0
    text = F.when(changed, F.col("kept_text")).otherwise(F.col("text"))
    return left.withColumns({"text": text, "n_chars": F.when(changed, F.length("kept_text").cast("bigint")).otherwise(F.col("n_chars"))}).select(*docs.columns)


def one_of_each_group(spark: SparkSession, docs: DataFrame, sf_dir: str) -> DataFrame:
    return ngram_join.keep_one(docs, width=WIDTH, percent=PERCENT)


def without_benchmark(spark: SparkSession, docs: DataFrame, sf_dir: str) -> DataFrame:
    return decontaminate.decontaminate(docs, table(spark, sf_dir, "benchmark"))


def coded(spark: SparkSession, docs: DataFrame, sf_dir: str) -> DataFrame:
    out = bpe.encode(docs, bpe.vocabulary_path(), emit=("n_tokens", "ids", "decoded_sha256"))
    return out.select("doc_id", "lang", "source", "n_chars", "n_tokens", "ids", "decoded_sha256")


STAGES = [
    ("language_id", known_language),
    ("line_dedup", without_shared_lines),
    ("ngram_jaccard_join", one_of_each_group),
    ("benchmark_decontamination", without_benchmark),
    ("bpe_coding", coded),
]


def _delete(spark: SparkSession, path: str) -> None:
    where = spark.sparkContext._jvm.org.apache.hadoop.fs.Path(path)
    where.getFileSystem(spark.sparkContext._jsc.hadoopConfiguration()).delete(where, True)


def run(spark: SparkSession, sf_dir: str) -> DataFrame:
    folder = f"{shared_folder(spark)}/corpus-pipeline-{uuid.uuid4().hex}"
    docs, before = table(spark, sf_dir, "documents"), None
    for k, (name, stage) in enumerate(STAGES):
        path = f"{folder}/{k}-{name}"
        stage(spark, docs, sf_dir).write.parquet(path)
        docs = spark.read.parquet(path)
        if before:
            _delete(spark, before)
        before = path
    return docs
