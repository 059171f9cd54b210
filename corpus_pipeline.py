"""A cleaning pipeline over documents: toxicity, line spread, near duplicates, decontamination, BPE encoding.

Every stage takes (spark, docs, sf_dir) and works on all documents that its predecessor kept. All but the last return
the columns of documents; each is written as Parquet and read again before the next one.

toxicity: documents that score 0.7 or more go; the model learns from labelled rows outside the held-out fold.
line_dedup: lines on five sites or more stay in one place only; no document goes, n_chars follows the text.
near_dedup: of each component at a similarity of 0.8 over five-word shingles, the document with the smallest id stays.
decontamination: documents that a benchmark item contaminates go.
bpe: doc_id, n_tokens, ids and a digest of the decoded text of what is left.

Nulls, empty and long texts, ties and empty tables are treated as the operators' modules say.
"""

from __future__ import annotations

from gramlens import _tokenizer_assets
from pyspark.sql import DataFrame, SparkSession, functions as F

from gramlens.llm.bpe import encode_documents
from gramlens.llm.common import Workspace, small_batches
from gramlens.llm.decontaminate import drop_contaminated
from gramlens.llm.lines import remove_boilerplate
from gramlens.llm.native import free_name, quoted
from gramlens.llm.neardup import drop_near_duplicates
from gramlens.llm.toxicity import score, train_from

TOXIC_FROM = 0.7


def toxicity(spark: SparkSession, docs: DataFrame, sf_dir: str) -> DataFrame:
    small_batches(spark)
    model = train_from(docs, spark.read.parquet(f"{sf_dir}/labels.parquet"))
    name = free_name(docs.columns, "toxicity")
    return score(docs, model, name=name).filter(F.col(name) < TOXIC_FROM).select(*map(quoted, docs.columns))


def line_dedup(spark: SparkSession, docs: DataFrame, sf_dir: str) -> DataFrame:
    done = remove_boilerplate(docs)
    return done.select(*[F.length("text").cast("bigint").alias(c) if c == "n_chars" else quoted(c) for c in docs.columns])


def near_dedup(spark: SparkSession, docs: DataFrame, sf_dir: str) -> DataFrame:
    small_batches(spark)
    return drop_near_duplicates(docs, size=5, num=80, den=100)


def decontamination(spark: SparkSession, docs: DataFrame, sf_dir: str) -> DataFrame:
    return drop_contaminated(docs, spark.read.parquet(f"{sf_dir}/benchmark.parquet"))


def bpe(spark: SparkSession, docs: DataFrame, sf_dir: str) -> DataFrame:
    small_batches(spark)
    return encode_documents(docs, _tokenizer_assets.path("word_bpe_49k.json"), form="ids")


STAGES = [("toxicity", toxicity), ("line_dedup", line_dedup), ("near_dedup", near_dedup), ("decontamination", decontamination), ("bpe", bpe)]

#: SQL can't express training and BPE; tests hold the stages against brute force.
ORACLE_SQL = None


def run(spark: SparkSession, sf_dir: str) -> DataFrame:
    space = Workspace(spark, "pipeline")
    docs = spark.read.parquet(f"{sf_dir}/documents.parquet")
    for name, stage in STAGES[:-1]:
        docs = space.keep(stage(spark, docs, sf_dir), name)
    return STAGES[-1][1](spark, docs, sf_dir)
