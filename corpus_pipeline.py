"""The training-text pipeline: each stage works on what the one before it kept.

quality classifier -> MinHash near-dedup -> substring dedup -> benchmark decontamination -> byte-pair encoding.
"""

from __future__ import annotations

from pyspark.sql import DataFrame, SparkSession
from pyspark.sql import functions as F

from countgrove.llm import bpe, decontaminate, line_dedup, near_dedup, quality
from countgrove.llm.support import keep

#: Ids of removed documents are broadcast up to this number, and joined by a shuffle beyond it.
BROADCAST_IDS = 1_000_000


def _table(spark: SparkSession, sf_dir: str, name: str) -> DataFrame:
    return spark.read.parquet(f"{sf_dir}/{name}.parquet")


def keep_good(spark: SparkSession, docs: DataFrame, sf_dir: str) -> DataFrame:
    """Documents that the co-trained quality classifier does not reject."""
    model = quality.fit(docs, _table(spark, sf_dir, "labels"))
    return quality.good_rows(docs, model)


def one_of_each_group(spark: SparkSession, docs: DataFrame, sf_dir: str) -> DataFrame:
    """Of documents linked at 0.8 over five-word shingles, the one of least id; rows of a null id stay."""
    groups = near_dedup.near_duplicates(docs, k=5, percent=80)
    gone = keep(groups.where("not kept and doc_id is not null").select("doc_id").distinct(), "pipeline-copies")
    return docs.join(F.broadcast(gone) if gone.count() <= BROADCAST_IDS else gone, "doc_id", "left_anti").select(*docs.columns)


def without_repeats(spark: SparkSession, docs: DataFrame, sf_dir: str) -> DataFrame:
    """Texts without lines and sentences that an earlier document (or place) has; n_chars follows."""
    out = line_dedup.remove_repeats(docs, removed_col="__spans", whole_lines=True).drop("__spans")
    return out.withColumn("n_chars", F.length("text").cast(docs.schema["n_chars"].dataType))


def without_leaks(spark: SparkSession, docs: DataFrame, sf_dir: str) -> DataFrame:
    """Documents in which no benchmark item was found."""
    return decontaminate.decontaminate(docs, _table(spark, sf_dir, "benchmark"))


def encoded(spark: SparkSession, docs: DataFrame, sf_dir: str) -> DataFrame:
    """Token ids of each text, and the digest of what they decode to."""
    from countgrove import _tokenizer_assets

    return bpe.encode_decode(docs, _tokenizer_assets.path("word_bpe_49k.json"), columns=("n_tokens", "ids", "ids_sha256", "decoded_sha256"))


STAGES = [("quality", keep_good), ("near_dedup", one_of_each_group), ("substring_dedup", without_repeats), ("decontamination", without_leaks), ("bpe", encoded)]
ORACLE_SQL = None  # co-training, sketches and merges are beyond SQL; tests/llm holds the stages against brute force


def run(spark: SparkSession, sf_dir: str) -> DataFrame:
    """All stages over `documents`, each written and read again."""
    docs = _table(spark, sf_dir, "documents")
    for name, stage in STAGES[:-1]:
        docs = keep(stage(spark, docs, sf_dir), f"pipeline-{name}")
    return STAGES[-1][1](spark, docs, sf_dir)
