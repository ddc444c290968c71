"""A training-corpus pipeline: each stage works on all that the one before it kept.

The stages are written as Parquet one after the other; all but the last return
the columns of ``documents``, the last returns the packed pieces.
"""

from __future__ import annotations

from pyspark.sql import DataFrame, SparkSession
from pyspark.sql import functions as F

from vertexspark.core.lineage import materialise
from vertexspark.llm import mixing, ngram_join, packing, pii, toxicity
from vertexspark.llm.common import fresh, table


def drop_toxic(spark: SparkSession, docs: DataFrame, sf_dir: str) -> DataFrame:
    """Documents whose toxicity score stays below the threshold of their language."""
    net = toxicity.fit(docs, table(spark, sf_dir, "labels"), lang="lang")
    name = fresh(docs, "score")
    scored = toxicity.score(docs, net, name=name)
    return scored.where(~toxicity.flagged(net, F.col("lang"), name)).select(*docs.columns)


def one_of_near_copies(spark: SparkSession, docs: DataFrame, sf_dir: str) -> DataFrame:
    """One document of each group that links of 0.8 on five-word shingles make."""
    return ngram_join.one_of_each(docs)


def pseudonyms(spark: SparkSession, docs: DataFrame, sf_dir: str) -> DataFrame:
    """Personal data replaced within its format."""
    return pii.pseudonymise(docs, spans=None)


def mixture(spark: SparkSession, docs: DataFrame, sf_dir: str) -> DataFrame:
    """Documents repeated so that sources meet their target weights."""
    rid = fresh(docs, "rid")
    numbered = ngram_join.numbered(docs, rid)
    return mixing.repeat(numbered, mixing.mix(numbered, key=rid, seed_by="doc_id"), key=rid).select(*docs.columns)


def packed(spark: SparkSession, docs: DataFrame, sf_dir: str) -> DataFrame:
    """Pieces of the mixed documents with their places in sequences."""
    from vertexspark import _tokenizer_assets

    out = packing.pack(docs, _tokenizer_assets.path("byte_bpe_50k.json"))
    return out.select("doc_id", "piece", "start", "length", "ids_crc32", "sequence_id", "offset")


STAGES = [
    ("toxicity", drop_toxic),
    ("ngram_join", one_of_near_copies),
    ("pii", pseudonyms),
    ("mixing", mixture),
    ("packing", packed),
]

ORACLE_SQL = None  # a trained classifier, a keyed permutation and a tokenizer are beyond SQL


def run(spark: SparkSession, sf_dir: str) -> DataFrame:
    docs = table(spark, sf_dir, "documents")
    for name, stage in STAGES[:-1]:
        docs = materialise(stage(spark, docs, sf_dir), name)
    return STAGES[-1][1](spark, docs, sf_dir)
