"""Connected components of an edge table that may be of any size.

Each round every node takes its smallest neighbour as parent, parents are
followed a few steps, and the edges are renamed to the parents and made
distinct, so the graph shrinks; the smallest node of a component is never
renamed and is what remains.  Rounds write their tables to the shared folder.
A node with very many edges is one key of the joins that rename them; it stands on
their left side, where the skew join of adaptive execution (on by default) splits
it.  Null ends are ignored; an empty table gives an empty result.
"""

from __future__ import annotations

from pyspark.sql import DataFrame
from pyspark.sql import functions as F

from distagg.sources.scratch import files_for, materialise


def components(edges: DataFrame, a: str = "a", b: str = "b") -> DataFrame:
    """(node, component) of every node of an edge; component is its smallest node."""
    ends = edges.select(F.col(a).cast("long").alias("a"), F.col(b).cast("long").alias("b")).where("a <> b")
    live = materialise(ends.select(F.least("a", "b").alias("a"), F.greatest("a", "b").alias("b")).distinct(), "cc-edges")
    labels = None
    while left := live.count():  # of a written table: read off its footers
        files = files_for(left)
        both = live.unionByName(live.select(F.col("b").alias("a"), F.col("a").alias("b")))
        parent = materialise(both.groupBy("a").agg(F.min("b").alias("p")).select(F.col("a").alias("node"), F.least("a", "p").alias("p")), "cc-parent", files)
        for _ in range(2):
            up = parent.select(F.col("node").alias("m"), F.col("p").alias("q"))
            parent = parent.join(up, F.col("p") == F.col("m"), "left").select("node", F.coalesce("q", "p").alias("p"))
        parent = materialise(parent, "cc-jump", files)
        pa, pb = (parent.select(F.col("node").alias(f"n{x}"), F.col("p").alias(f"p{x}")) for x in "ab")
        renamed = live.join(pa, F.col("a") == F.col("na")).join(pb, F.col("b") == F.col("nb"))
        live = materialise(renamed.where("pa <> pb").select(F.least("pa", "pb").alias("a"), F.greatest("pa", "pb").alias("b")).distinct(), "cc-edges", files)
        if labels is None:
            labels = parent.select("node", F.col("p").alias("component"))
        else:
            up = parent.select(F.col("node").alias("m"), F.col("p").alias("q"))
            labels = labels.join(up, F.col("component") == F.col("m"), "left").select("node", F.coalesce("q", "component").alias("component"))
    if labels is None:
        return live.select(F.col("a").alias("node"), F.col("b").alias("component"))
    return labels
