"""Fixed-point numbers: sums of them don't depend on the order of rows, and engines agree on them by value."""

from __future__ import annotations

from pyspark.sql import Column
from pyspark.sql import functions as F

UNIT = 1_000_000_000
#: A score is a sum of products of two weights in units of 1e-9.
SCORE_UNIT = UNIT * UNIT
#: Below 1 by rounding: how far the score of an exact copy may fall short.
SLACK = 10**12


def nearest(x: Column) -> Column:
    """Rounded half up to a whole number."""
    return F.floor(x + F.lit(0.5)).cast("long")


def tau_units(tau: float) -> int:
    """A threshold in score units. Thresholds lie in (0, 1]: at 0 even sets without a common token would count."""
    if not 0 < tau <= 1:
        raise ValueError(f"a threshold lies in (0, 1], not {tau}")
    return round(tau * SCORE_UNIT) - (SLACK if tau == 1 else 0)
