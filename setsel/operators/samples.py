"""Samples of the inverted lists that agree on ids: an entry is kept if the hash of its id is below a cut-off."""

from __future__ import annotations

from pyspark.sql import DataFrame, Window
from pyspark.sql import functions as F

from setsel.functions.fixed import UNIT
from setsel.functions.hashing import DOMAIN, band, cutoff, h60

from . import weights

#: Bytes of an entry as the literature counts them: an id and a weight of four bytes each.
PAIR_BYTES = 8


def coordinated(postings: DataFrame, rate: float) -> DataFrame:
    """One pass, no shuffle: entries whose id hashes to the lowest `rate` of the domain. On a layout by hash band the
    band filter prunes partitions and the other is pushed to the scan."""
    top = cutoff(rate)
    return postings.where((F.col("hband") <= top // (DOMAIN // 1000)) & (F.col("h") <= F.lit(top)))


def sets_first(tokens: DataFrame, rate: float, scheme: str = "tfidf", salt: int | str = 0) -> DataFrame:
    """The same sample without building all postings: the dictionary sees all tokens, everything after it only the sets
    that the hash keeps. The way for very large collections."""
    dictionary = weights.dictionary(tokens)
    kept = tokens.where(h60(F.col("sid"), salt) <= F.lit(cutoff(rate)))
    return weights.postings(kept, dictionary, weights.lengths(kept, dictionary, salt), scheme)


def resalted(postings: DataFrame, salt: int | str) -> DataFrame:
    """The same entries under another hash of their ids, for a run that is independent of the first."""
    return postings.withColumn("h", h60(F.col("sid"), salt)).withColumn("hband", band(F.col("h")))


def shrink(sample: DataFrame, rate: float) -> DataFrame:
    """A smaller budget's sample is a part of a larger one's."""
    return coordinated(sample, rate)


def cutoff_for_budget(postings: DataFrame, budget: float, unit: str = "pct", exact: bool = False) -> float:
    """The rate that keeps a budget: per cent, bytes (of 8-byte pairs) or rows of the index.

    exact: the quantile of the hashes in the index itself, so that the sample's size is met up to the quantile's error.
    """
    if unit == "pct":
        share = budget / 100
    else:
        total = postings.count()
        share = budget / total / (PAIR_BYTES if unit == "bytes" else 1) if total else 1.0
    share = min(1.0, share)
    if not exact:
        return share
    found = postings.agg(F.percentile_approx("h", share, 100_000)).first()[0]
    return min(1.0, found / DOMAIN) if found is not None else share


def solve_rates(rate: float, low_share: float, ratio: float = 3.0) -> tuple[float, float]:
    """(y, z): rates of light and heavy lists with z = ratio * y whose overall rate is `rate`; low_share: the light
    lists' share of all entries."""
    y = rate / (low_share + ratio * (1 - low_share))
    return y, min(1.0, ratio * y)


#: Named preset of the two rates: 3 % of the light lists, 9 % of the heavy ones.
PRESET = (0.03, 0.09)


def low_share(postings: DataFrame, dictionary: DataFrame, idf_cut: float) -> float:
    """Share of entries in lists whose token weighs less than idf_cut."""
    light = (F.col("idf9") < F.lit(int(idf_cut * UNIT))).cast("double")
    return dictionary.agg(F.sum(light * F.col("df")) / F.sum("df")).first()[0] or 0.0


def two_rate(postings: DataFrame, dictionary: DataFrame, idf_cut: float, y: float, z: float) -> DataFrame:
    """Entries of light lists at rate y, of heavy ones (idf >= idf_cut) at rate z; adds `heavy`."""
    named = postings.join(dictionary.select("token", (F.col("idf9") >= F.lit(int(idf_cut * UNIT))).alias("heavy")), "token")
    return named.where(F.col("h") <= F.when(F.col("heavy"), F.lit(cutoff(z))).otherwise(F.lit(cutoff(y))))


def capped(postings: DataFrame, k: int) -> DataFrame:
    """The k entries of each list with the smallest hashes; adds `x_t`, the list's own cut-off (the whole domain for
    lists that fit). A query's lists agree on ids up to the least of their cut-offs. Bounded space for long lists."""
    w = Window.partitionBy("token").orderBy("h", "sid")
    ranked = postings.withColumn("_r", F.row_number().over(w)).where(F.col("_r") <= k + 1)
    # the list's cut-off lies just below its first entry that is left out
    out = ranked.withColumn("x_t", F.coalesce(F.min(F.when(F.col("_r") == k + 1, F.col("h") - 1)).over(Window.partitionBy("token")), F.lit(DOMAIN)))
    return out.where(F.col("_r") <= k).drop("_r")
