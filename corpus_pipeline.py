"""A corpus from raw documents to packed token ids, one training-data operator a stage.

Each stage takes (spark, docs, sf_dir); ``run`` writes what it returns to the shared
folder and reads it again for the next one. In every stage null and empty texts are
documents like others and very long ones are read whole; rows with a null doc_id and
rows that repeat are kept as far as the docstring doesn't say otherwise; an empty table
gives an empty table; columns beside those named are carried along, whatever their
names, up to the last stage.
"""

from __future__ import annotations

from pyspark.sql import DataFrame, SparkSession

from arrivalcast.llm import decontam, mixing, packing, simhash, toxicity
from arrivalcast.llm.shared import discard, saved, settled  # noqa: F401


def _table(spark: SparkSession, sf_dir: str, name: str) -> DataFrame:
    return spark.read.parquet(f"{sf_dir}/{name}.parquet")


def drop_toxic(spark: SparkSession, docs: DataFrame, sf_dir: str) -> DataFrame:
    """Documents that the toxicity operator doesn't reject; without labels of both classes all stay. Repeated rows share a score."""
    return toxicity.screen(docs, _table(spark, sf_dir, "labels"))


def drop_near_copies(spark: SparkSession, docs: DataFrame, sf_dir: str) -> DataFrame:
    """One document of each group of near copies: five-word shingles, similarity of 0.8 or more.

    The smallest doc_id stays, with all rows that repeat it; null and empty texts are one group; rows with a null doc_id stay.
    """
    return simhash.keep_one(docs)


def drop_leaks(spark: SparkSession, docs: DataFrame, sf_dir: str) -> DataFrame:
    """Documents that hold no benchmark item; rows with a null doc_id stay. An empty benchmark rejects nothing."""
    return decontam.clean(docs, _table(spark, sf_dir, "benchmark"))


def mix_sources(spark: SparkSession, docs: DataFrame, sf_dir: str) -> DataFrame:
    """Documents as often as the mix takes them, in training order; a text without words has size 0 and is taken like its neighbours. Ties go by doc_id."""
    return mixing.mix(docs)


def pack_ids(spark: SparkSession, docs: DataFrame, sf_dir: str) -> DataFrame:
    """Packed rows of token ids, shards in training order; ``docs`` is read from the files of the mix. Every row of it is packed."""
    return packing.pack(docs, ordered=True)


STAGES = [
    ("toxicity", drop_toxic),
    ("simhash_near_dedup", drop_near_copies),
    ("benchmark_decontamination", drop_leaks),
    ("mix_sources", mix_sources),
    ("pack_token_ids", pack_ids),
]

#: Learned scores, fingerprints and token ids are beyond SQL; tests/llm compares run() with a plain version.
ORACLE_SQL = None


def run(spark: SparkSession, sf_dir: str) -> DataFrame:
    """All stages over the documents of ``sf_dir``; a stage's own tables go once its result is written, its input once the next one's is."""
    docs, before = _table(spark, sf_dir, "documents"), None
    for name, stage in STAGES:
        docs = settled(lambda stage=stage, docs=docs: stage(spark, docs, sf_dir), name)
        if before is not None:
            discard(before)
        before = docs
    return docs
