"""The hash that orders set ids: the same function of an id in every list, so samples of lists agree on ids."""

from __future__ import annotations

from pyspark.sql import Column
from pyspark.sql import functions as F

#: Size of the hash domain: 60 bits of SHA-1.
DOMAIN = 1 << 60


def salted(salt: int | str) -> str:
    """Prefix of the hashed string; none for run 0, else the run and a separator, so that salt and id can't merge."""
    return "" if salt == 0 else f"{salt}|"


def h60(key: Column, salt: int | str = 0) -> Column:
    """Hash of a key to [0, 2^60)."""
    text = F.concat(F.lit(salted(salt)), key.cast("string"))
    return F.conv(F.substring(F.sha1(text), 1, 15), 16, 10).cast("long")


def cutoff(rate: float) -> int:
    """The largest hash that a sample of this rate keeps."""
    if not 0 < rate <= 1:
        raise ValueError(f"a rate lies in (0, 1], not {rate}")
    return int(rate * DOMAIN)


def band(h: Column) -> Column:
    """Per mille of the hash domain: the partition of a stored sample."""
    return F.floor(h / F.lit(DOMAIN // 1000)).cast("int")
