"""Gates that spare long lists of light tokens.

Ranks order a query's tokens from the heaviest. If the best rank that a set matches is i, then for a set whose tokens
occur once, score <= sum of idf^2 over the ranks from i on, over the product of the lengths; so a set that reaches tau
is no longer than that sum over tau times the query's length. With repeated tokens the sum is multiplied by the largest
tf that the set matches.

The second gate needs no length: the ranks from i on can add at most the root of the sum of their squared query weights
(Cauchy-Schwarz), and at most the sum of their query weights times their lists' top weights.
"""

from __future__ import annotations

from pyspark.sql import Column, DataFrame, Window
from pyspark.sql import functions as F

from setsel.functions.fixed import UNIT

#: Room for rounding of the fixed-point weights.
ROOM = 1.000001


def length_gates(query_tokens: DataFrame, tau: float) -> DataFrame:
    """Adds `gate`: the greatest length of a set whose best rank is this one, for tf 1."""
    rest = Window.partitionBy("qid").orderBy("rk").rowsBetween(Window.currentRow, Window.unboundedFollowing)
    idf = F.col("idf9") / F.lit(float(UNIT))
    return query_tokens.withColumn("gate", F.sum(F.col("qtf") * idf * idf).over(rest) * F.lit(ROOM) / (F.lit(tau) * F.col("qlen")))


def suffix_gates(query_tokens: DataFrame, stats: DataFrame, tau: float) -> DataFrame:
    """Adds `opens`: whether a set whose best rank is this one can reach tau. stats: list_stats()."""
    rest = Window.partitionBy("qid").orderBy("rk").rowsBetween(Window.currentRow, Window.unboundedFollowing)
    named = query_tokens.join(stats.select("token", "top_w9"), "token", "left")
    q, top = F.col("qw9") / F.lit(float(UNIT)), F.coalesce(F.col("top_w9"), F.lit(0)) / F.lit(float(UNIT))
    most = F.least(F.sqrt(F.sum(q * q).over(rest)), F.sum(q * top).over(rest))
    return named.withColumn("opens", most * F.lit(ROOM) >= F.lit(tau)).drop("top_w9")


def is_gated(query_tokens: DataFrame) -> bool:
    return {"opens", "gate"} <= set(query_tokens.columns)


def gated(query_tokens: DataFrame, stats: DataFrame | None, tau: float) -> DataFrame:
    """Both gates, unless the query tokens have them."""
    return query_tokens if is_gated(query_tokens) else length_gates(suffix_gates(query_tokens, stats, tau), tau)


def entry_opens() -> Column:
    """Whether an entry lets its set be an answer, by the gates of the entry's own rank. The set's largest tf stands for
    the largest that it matches, which isn't known before its entries meet."""
    return F.col("opens") & (F.col("len") <= F.col("gate") * F.col("set_max_tf"))


def kept_lists(query_tokens: DataFrame, stats: DataFrame, tau: float) -> DataFrame:
    """The query tokens whose lists are read under whole-list skipping: the list's top weight reaches the weight that a
    set at the gate's length has. A set found in a kept list loses what skipped lists would add, so answers can be lost."""
    gated = length_gates(query_tokens, tau).join(stats.select("token", "top_w9"), "token")
    return gated.where(F.col("top_w9") / F.lit(float(UNIT)) >= F.col("idf9") / F.lit(float(UNIT)) / F.col("gate")).drop("gate", "top_w9")
