"""Decomposition of strings and rows into token multi-sets: (sid, token, tf).

Null texts and texts without tokens give no set. Ids must be unique among the sources; see checked_ids().
"""

from __future__ import annotations

from pyspark.sql import Column, DataFrame
from pyspark.sql import functions as F


def _counted(df: DataFrame, sid: str, tokens: Column, dedup: bool) -> DataFrame:
    """tf is counted inside the row: no shuffle, as all tokens of a set come from one row."""
    listed = df.select(F.col(sid).alias("sid"), tokens.alias("_t")).where(F.size("_t") > 0)
    names = listed.select("sid", "_t", F.explode(F.array_distinct("_t")).alias("token"))
    tf = F.lit(1) if dedup else F.size(F.filter("_t", lambda x: x == F.col("token")))
    return names.select("sid", "token", tf.cast("int").alias("tf"))


def _flat_counted(df: DataFrame, sid: str, tokens: Column, dedup: bool) -> DataFrame:
    long = df.select(F.col(sid).alias("sid"), F.explode(tokens).alias("token"))
    return long.groupBy("sid", "token").agg((F.lit(1) if dedup else F.count("*")).cast("int").alias("tf"))


def gram_list(s: Column, q: int = 3) -> Column:
    """Substrings of q characters, with repeats; a shorter string is one."""
    return F.transform(F.sequence(F.lit(1), F.greatest(F.length(s) - F.lit(q - 1), F.lit(1))), lambda i: F.substring(s, i, F.lit(q)))


def word_list(s: Column, lower: bool = True) -> Column:
    """Runs of letters and digits, with repeats."""
    return F.array_remove(F.split(F.lower(s) if lower else s, r"[^\p{L}\p{N}]+"), "")


def qgrams(df: DataFrame, sid: str, text: str, q: int = 3, pad: str | None = None, dedup: bool = False) -> DataFrame:
    """Substrings of q characters; a shorter string is one token. pad: a character set q - 1 times at both ends."""
    if q < 1:
        raise ValueError("q is 1 at least")
    s = F.col(text) if pad is None else F.concat(F.lit(pad * (q - 1)), F.col(text), F.lit(pad * (q - 1)))
    return _flat_counted(df.where(F.length(text) > 0), sid, gram_list(s, q), dedup)


def words(df: DataFrame, sid: str, text: str, lower: bool = True, dedup: bool = False) -> DataFrame:
    """Runs of letters and digits."""
    return _flat_counted(df.where(F.col(text).isNotNull()), sid, word_list(F.col(text), lower), dedup)


def from_rows(df: DataFrame, sid: str, token: str, dedup: bool = False) -> DataFrame:
    """Sets that a fact table holds: its rows with the same id."""
    rows = df.select(F.col(sid).alias("sid"), F.col(token).cast("string").alias("token")).where("sid is not null and token is not null")
    return rows.groupBy("sid", "token").agg((F.lit(1) if dedup else F.count("*")).cast("int").alias("tf"))


def from_arrays(df: DataFrame, sid: str, tokens: str, dedup: bool = False) -> DataFrame:
    """A set-valued column of strings."""
    return _counted(df, sid, F.filter(F.col(tokens), lambda t: t.isNotNull()), dedup)


def nested(tokens: DataFrame) -> DataFrame:
    """(sid, toks): the nested form, array<struct<token, tf>>."""
    return tokens.groupBy("sid").agg(F.array_sort(F.collect_list(F.struct("token", "tf"))).alias("toks"))


def checked_ids(df: DataFrame, sid: str) -> DataFrame:
    """The sources themselves, failing at run time on an id that occurs twice."""
    twice = df.groupBy(sid).count().where("count > 1").limit(1)
    if twice.count():
        raise ValueError(f"{sid} is not unique")
    return df
