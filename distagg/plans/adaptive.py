"""Putting a merge level in at run time, from what the first stage has made."""

from __future__ import annotations

from pyspark.sql import DataFrame
from pyspark.sql import functions as F

WORTH = 1.5


def expected_reduction(partials: DataFrame, keys: list[str]) -> float:
    """Partial rows for each distinct key, the most that merging can save."""
    row = partials.agg(F.count(F.lit(1)).alias("n"), F.approx_count_distinct(F.struct(*keys)).alias("d")).first()
    return row["n"] / max(1, row["d"])


def should_merge_by_rack(partials: DataFrame, keys: list[str], least: float = WORTH) -> bool:
    """A level pays if states of a key are still many when the stage is done."""
    return expected_reduction(partials, keys) >= least
