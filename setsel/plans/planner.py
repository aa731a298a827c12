"""What an estimate is for: choosing how a similarity selection is run and joined."""

from __future__ import annotations

from dataclasses import dataclass

from pyspark.sql import DataFrame
from pyspark.sql import functions as F

ROW_BYTES, BROADCAST_BYTES, INDEX_SHARE = 64, 32 << 20, 0.02


@dataclass(frozen=True)
class Choice:
    access: str  # index or scan
    join: str  # broadcast or merge
    rows: float


def choose(estimate: float, n_sets: int, row_bytes: int = ROW_BYTES, broadcast_bytes: int = BROADCAST_BYTES, index_share: float = INDEX_SHARE) -> Choice:
    """Reads the index below `index_share` of the collection (where random access still beats a scan) and broadcasts the
    answers into a following join while their estimated bytes are within the bound."""
    access = "index" if estimate <= index_share * n_sets else "scan"
    return Choice(access, "broadcast" if estimate * row_bytes <= broadcast_bytes else "merge", estimate)


def hinted(answers: DataFrame, choice: Choice) -> DataFrame:
    return answers.hint("broadcast" if choice.join == "broadcast" else "merge")


def choices(estimates: DataFrame, n_sets: int, row_bytes: int = ROW_BYTES, broadcast_bytes: int = BROADCAST_BYTES, index_share: float = INDEX_SHARE) -> DataFrame:
    """choose() for a table of estimates: adds `access` and `join`."""
    access = F.when(F.col("estimate") <= F.lit(index_share * n_sets), "index").otherwise("scan")
    return estimates.withColumn("access", access).withColumn("join", F.when(F.col("estimate") * row_bytes <= broadcast_bytes, "broadcast").otherwise("merge"))
