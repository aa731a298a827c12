"""A collection's index in one object, and its lists ranked by weight."""

from __future__ import annotations

from dataclasses import dataclass

from pyspark.sql import DataFrame, Window
from pyspark.sql import functions as F

from setsel.sources.scratch import settled

from . import weights


@dataclass
class Index:
    """The tables that belong to one collection and epoch; DataFrames, so nothing runs until it is used."""

    tokens: DataFrame
    dictionary: DataFrame
    lengths: DataFrame
    postings: DataFrame
    scheme: str = "tfidf"
    salt: int | str = 0

    def queries(self, sids: DataFrame) -> DataFrame:
        """Sets of the collection as queries; sids: a column `sid`."""
        own = self.tokens.join(sids.select("sid").distinct(), "sid", "left_semi").withColumnRenamed("sid", "qid")
        return weights.query_tokens(own, self.dictionary, self.scheme)

    def external(self, tokens: DataFrame) -> DataFrame:
        """Sets from elsewhere as queries: (sid, token, tf)."""
        return weights.query_tokens(tokens.withColumnRenamed("sid", "qid"), self.dictionary, self.scheme)


def build(tokens: DataFrame, scheme: str = "tfidf", salt: int | str = 0, epoch: int = 0, store: bool = False) -> Index:
    """tokens: (sid, token, tf). store: settle each table in the shared folder, for many queries in one session; the
    postings are then clustered by token and hash, so that lists and rates prune row groups."""
    keep = settled if store else lambda df, name: df
    tokens = keep(tokens, "tokens")
    dictionary = keep(weights.dictionary(tokens, epoch), "dictionary")
    lengths = keep(weights.lengths(tokens, dictionary, salt), "lengths")
    postings = weights.postings(tokens, dictionary, lengths, scheme)
    if store:
        postings = settled(postings.repartition("token", "hband").sortWithinPartitions("token", "h"), "postings")
    return Index(tokens, dictionary, lengths, postings, scheme, salt)


def ranked(postings: DataFrame, fine: int = 4096) -> DataFrame:
    """Adds `pos`: the place of each entry in its list by falling weight, ties by id, from 1.

    Two levels, so that a long list isn't ranked by one task: a list is cut by weight into parts; the sizes of the parts
    before give each part's start, a window inside it the rest.
    """
    cut = postings.withColumn("_part", F.floor(F.col("w9") / F.lit(1_000_000_000 // fine)))
    sizes = cut.groupBy("token", "_part").agg(F.count("*").alias("_n"))
    upto = Window.partitionBy("token").orderBy(F.col("_part").desc()).rowsBetween(Window.unboundedPreceding, Window.currentRow)
    ahead = sizes.withColumn("_ahead", F.sum("_n").over(upto) - F.col("_n")).drop("_n")
    inside = Window.partitionBy("token", "_part").orderBy(F.col("w9").desc(), "sid")
    placed = cut.withColumn("_in", F.row_number().over(inside)).join(ahead, ["token", "_part"])
    return placed.withColumn("pos", (F.col("_ahead") + F.col("_in")).cast("long")).drop("_part", "_in", "_ahead")
