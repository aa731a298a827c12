"""Token weights and normalised lengths.

A token in df of N sets weighs log2(1 + N / df). A set's length is the root of the sum of its squared tf * weight. The
partial weight of a token in a set is tf * weight / length, in (0, 1]; a score is the sum over common tokens of the
product of the query's and the set's partial weights: cosine similarity. See functions.fixed for the units.
"""

from __future__ import annotations

from pyspark.sql import Column, DataFrame
from pyspark.sql import functions as F

from setsel.functions.fixed import UNIT, nearest
from setsel.functions.hashing import band, h60

SCHEMES = ("tfidf", "bm25", "jaccard")
#: Epochs that as_of() broadcasts at most.
MAX_EPOCHS = 100_000


def idf9(n: Column, df: Column) -> Column:
    return nearest(F.log2(F.lit(1.0) + n / df) * UNIT)


def n_sets(tokens: DataFrame) -> DataFrame:
    """One row: N, the number of sets."""
    return tokens.agg(F.count_distinct("sid").alias("n"))


def dictionary(tokens: DataFrame, epoch: int = 0) -> DataFrame:
    """(token, df, idf9, max_tf, n, epoch): weights frozen at an epoch. N joins as one row, without a driver round trip."""
    per = tokens.groupBy("token").agg(F.count("*").alias("df"), F.max("tf").alias("max_tf"))
    return per.crossJoin(F.broadcast(n_sets(tokens))).select("token", "df", idf9(F.col("n"), F.col("df")).alias("idf9"), "max_tf", "n", F.lit(epoch).alias("epoch"))


def _weighed(tokens: DataFrame, dictionary_: DataFrame) -> DataFrame:
    return tokens.join(dictionary_.select("token", "idf9"), "token")


def lengths(tokens: DataFrame, dictionary_: DataFrame, salt: int | str = 0) -> DataFrame:
    """(sid, len, size, set_max_tf, h): one row a set; the id is hashed here, once for each set."""
    x = F.col("tf") * F.col("idf9") / F.lit(float(UNIT))
    per = _weighed(tokens, dictionary_).groupBy("sid").agg(
        F.sqrt(F.sum(nearest(x * x * 1e6)) / 1e6).alias("len"), F.sum("tf").alias("size"), F.max("tf").alias("set_max_tf"),
    )
    return per.withColumn("h", h60(F.col("sid"), salt))


def postings(tokens: DataFrame, dictionary_: DataFrame, lengths_: DataFrame, scheme: str = "tfidf", k1: float = 1.2, b: float = 0.75) -> DataFrame:
    """The inverted lists, a row (token, sid, tf, w9, len, size, set_max_tf, h, hband) for each entry.

    bm25: the weight of a token in a set is the saturated tf over its limit, in (0, 1]. jaccard: 1 for every token.
    """
    all_ = _weighed(tokens, dictionary_).join(lengths_, "sid")
    if scheme == "tfidf":
        w = F.col("tf") * F.col("idf9") / F.col("len")
    elif scheme == "bm25":
        mean = lengths_.agg(F.avg("size").alias("mean_size"))
        all_ = all_.crossJoin(F.broadcast(mean))
        w = F.lit(float(UNIT)) * F.col("tf") / (F.col("tf") + k1 * (1 - b + b * F.col("size") / F.col("mean_size")))
    elif scheme == "jaccard":
        w = F.lit(float(UNIT))
    else:
        raise ValueError(f"scheme is one of {SCHEMES}")
    return all_.select("token", "sid", "tf", nearest(w).alias("w9"), "len", "size", "set_max_tf", "h", band(F.col("h")).alias("hband"))


def list_stats(postings_: DataFrame) -> DataFrame:
    """(token, list_size, top_w9): what pruning needs to know of each list."""
    return postings_.groupBy("token").agg(F.count("*").alias("list_size"), F.max("w9").alias("top_w9"))


def query_tokens(tokens: DataFrame, dictionary_: DataFrame, scheme: str = "tfidf") -> DataFrame:
    """(qid, token, qtf, idf9, qw9, rk, qlen, known) of queries given as (qid, token, tf).

    rk: 1 for the heaviest token, ties by token. A token that no set holds has no list but counts in the length, with
    the weight of a token that one set holds.
    """
    n = dictionary_.agg(F.coalesce(F.max("n"), F.lit(1)).alias("_n"))
    joined = tokens.join(dictionary_.select("token", "idf9"), "token", "left").crossJoin(F.broadcast(n))
    weighed = joined.select("qid", "token", F.col("tf").alias("qtf"), F.col("idf9").isNotNull().alias("known"), F.coalesce("idf9", idf9(F.col("_n"), F.lit(1))).alias("idf9"))
    x = F.col("qtf") * F.col("idf9") / F.lit(float(UNIT))
    per = weighed.groupBy("qid").agg(F.sqrt(F.sum(nearest(x * x * 1e6)) / 1e6).alias("qlen"), F.sum("idf9").alias("_mass"), F.sum("qtf").alias("qsize"))
    rank = F.row_number().over(_by_weight())
    if scheme == "tfidf":
        w = F.col("qtf") * F.col("idf9") / F.col("qlen")
    elif scheme == "bm25":  # shares of the query's mass, so that a score lies in [0, 1]
        w = F.lit(float(UNIT)) * F.col("idf9") / F.col("_mass")
    else:
        w = F.lit(float(UNIT))
    return weighed.join(per, "qid").select("qid", "token", "qtf", "idf9", nearest(w).alias("qw9"), rank.cast("int").alias("rk"), "qlen", "qsize", "known")


def _by_weight():
    from pyspark.sql import Window

    return Window.partitionBy("qid").orderBy(F.col("idf9").desc(), "token")


def as_of(dictionaries: DataFrame, epochs: DataFrame, at: DataFrame) -> DataFrame:
    """(qid, token, df, idf9, max_tf, n, epoch): for each query the dictionary of the last epoch that began by its time.

    dictionaries: several epochs of dictionary(); epochs: (epoch, since); at: (qid, ts). Epochs are few, queries meet them
    by an aggregation, and only then the dictionaries, by epoch.
    """
    if epochs.limit(MAX_EPOCHS + 1).count() > MAX_EPOCHS:
        raise ValueError(f"more than {MAX_EPOCHS} epochs")
    last = at.join(F.broadcast(epochs), F.col("since") <= F.col("ts")).groupBy("qid").agg(F.max_by("epoch", F.struct("since", "epoch")).alias("epoch"))
    return last.join(dictionaries, "epoch").select("qid", "token", "df", "idf9", "max_tf", "n", "epoch")


def reweighed(postings_: DataFrame, tokens: DataFrame, epoch: int) -> tuple[DataFrame, DataFrame]:
    """(dictionary, postings) of a new epoch for the present tokens; ids keep their hashes, so samples stay comparable."""
    fresh = dictionary(tokens, epoch)
    hashes = postings_.select("sid", F.col("h").alias("_h")).distinct()
    lens = lengths(tokens, fresh).join(hashes, "sid", "left").withColumn("h", F.coalesce("_h", "h")).drop("_h")
    return fresh, postings(tokens, fresh, lens)
