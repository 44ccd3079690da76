"""A corpus pipeline of five stages over ``documents``; counted as part of the llm subpackage.

Each stage takes (spark, docs, sf_dir) and returns what it keeps. All but the last return the columns of ``docs``.
"""

from __future__ import annotations

from pyspark.sql import DataFrame, SparkSession

from profilespark.llm.bpe import encode_documents
from profilespark.llm.common import table, written
from profilespark.llm.exact_dedup import drop_exact_duplicates
from profilespark.llm.mixing import mixed_rows
from profilespark.llm.near import drop_near_copies
from profilespark.llm.simhash import RADIUS
from profilespark.llm.toxicity import drop_toxic


def toxicity(spark: SparkSession, docs: DataFrame, sf_dir: str) -> DataFrame:
    """Documents not predicted toxic, by a model fitted on the labelled ones among ``docs``."""
    return drop_toxic(docs, table(spark, sf_dir, "labels"))


def exact_dedup(spark: SparkSession, docs: DataFrame, sf_dir: str) -> DataFrame:
    """One document of each group of equal texts (A-Z lower-cased): the largest doc_id."""
    return drop_exact_duplicates(docs)


def simhash(spark: SparkSession, docs: DataFrame, sf_dir: str) -> DataFrame:
    """One document of each near-duplicate group: the smallest doc_id. SimHash fingerprints link as in ``op1_simhash``, and so do pairs of a Jaccard
    similarity of 0.8 or more on 5-word shingles, most of which are further apart than the fingerprints' radius."""
    return drop_near_copies(docs, radius=RADIUS)


def mixing(spark: SparkSession, docs: DataFrame, sf_dir: str) -> DataFrame:
    """Documents as often as the mix takes them."""
    return mixed_rows(docs)


def bpe(spark: SparkSession, docs: DataFrame, sf_dir: str) -> DataFrame:
    """Token ids of every document, with digests of the ids and of the text decoded from them."""
    return encode_documents(docs, keep=tuple(c for c in ("lang", "source") if c in docs.columns))


STAGES = [("toxicity", toxicity), ("exact_dedup", exact_dedup), ("simhash", simhash), ("mixing", mixing), ("bpe", bpe)]

#: The learned and iterative stages are not expressible in SQL; tests compare with a brute-force version.
ORACLE_SQL = None


def run(spark: SparkSession, sf_dir: str) -> DataFrame:
    """All stages; what each keeps is written to the shared folder and read again."""
    docs = table(spark, sf_dir, "documents")
    for name, stage in STAGES[:-1]:
        docs = written(stage(spark, docs, sf_dir), name)
    return STAGES[-1][1](spark, docs, sf_dir)
