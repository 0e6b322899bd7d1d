"""All queries of the library by name, with their SQL."""

from __future__ import annotations

from distagg.apps import page_rank, summaries, word_stats, word_top
from distagg.functions import scalars
from distagg.measure import queries as measured
from distagg.operators import relational
from distagg.sources import formats
from distagg.streaming import streams

MODULES = [word_stats, word_top, page_rank, summaries, measured, relational, scalars, formats, streams]


def queries() -> dict:
    return {name: q for m in MODULES for name, q in m.QUERIES.items()}


def oracle_sql() -> dict:
    return {name: sql for m in MODULES for name, sql in m.ORACLE.items()}
