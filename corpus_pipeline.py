"""A corpus pipeline: five stages over `documents`, each an operator of setsel.llm, each written and read again.

1. quality classifier: documents whose probability of the best grade is too low go
2. SimHash near-dedup: one document of each group of near copies stays
3. suffix-array dedup: passages of 100 bytes and more that occur earlier are cut from the texts
4. mixing sources to target weights: rows are repeated or left out by their source's target (whole documents)
5. packing: pieces in optimal length buckets and token-budget batches
"""

from __future__ import annotations

from pyspark.sql import DataFrame, SparkSession
from pyspark.sql import functions as F

from setsel.llm import mixing, neardup, packing, quality, suffixes
from setsel.llm.common import table, written


def good_enough(spark: SparkSession, docs: DataFrame, sf_dir: str) -> DataFrame:
    model = quality.learn(docs, quality.graded(table(spark, sf_dir, "labels")))
    return quality.classify(docs, model, columns=tuple(docs.columns)).where("keep").select("row.*")


def one_of_each(spark: SparkSession, docs: DataFrame, sf_dir: str) -> DataFrame:
    return neardup.survivors(docs)


def without_repeats(spark: SparkSession, docs: DataFrame, sf_dir: str) -> DataFrame:
    out = suffixes.clean(docs)
    return out.withColumn("n_chars", F.length("text").cast(docs.schema["n_chars"].dataType)) if "n_chars" in docs.columns else out


def mixed(spark: SparkSession, docs: DataFrame, sf_dir: str) -> DataFrame:
    return mixing.mixed(docs)


def packed(spark: SparkSession, docs: DataFrame, sf_dir: str) -> DataFrame:
    # with doc_id, the hash tells the piece's text also where ids are shared or null
    return packing.pack(docs.withColumn("text_hash", F.xxhash64("text")), columns=("source", "lang", "text_hash"))


STAGES = [("quality", good_enough), ("near-dedup", one_of_each), ("suffix-dedup", without_repeats), ("mix", mixed), ("pack", packed)]
#: The fit, the fingerprints and the hypergeometric draw have no SQL form; tests compare with brute force.
ORACLE_SQL = None


def run(spark: SparkSession, sf_dir: str) -> DataFrame:
    docs = table(spark, sf_dir, "documents")
    for name, stage in STAGES:
        docs = written(stage(spark, docs, sf_dir), name)
    return docs
