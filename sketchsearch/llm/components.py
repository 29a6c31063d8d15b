"""Connected components of links, by rounds of contraction.

In each round every node moves to the node of least priority among itself and
its neighbours, priorities being a hash of the node and the round, so that long
chains shrink as fast as stars. Links are rewritten to the nodes' new places,
loops and repeats fall away, and a table remembers where each original node now
is. Rounds end when no link is left; a component of n nodes takes O(log n).

Everything stays in DataFrames; each round's two tables are written to the
shared folder, so lineage stays short and a lost executor costs one round.
"""

from __future__ import annotations

from pyspark.sql import DataFrame
from pyspark.sql import functions as F

from .common import drop_written, written


def components(links: DataFrame, max_rounds: int = 60) -> DataFrame:
    """From (a, b): (node, root) for every node that has a link. Nulls link nothing."""
    edges = written(links.where("a != b").select(F.least("a", "b").alias("a"), F.greatest("a", "b").alias("b")).distinct(), "links")
    places = None
    for turn in range(max_rounds):
        if edges.isEmpty():
            break
        both = edges.select(F.col("a").alias("node"), F.col("b").alias("other")).unionByName(edges.select(F.col("b").alias("node"), F.col("a").alias("other")))
        best = F.min(F.struct(F.xxhash64("other", F.lit(turn)).alias("p"), F.col("other").alias("at")))
        near = both.groupBy("node").agg(best.alias("best"))
        own = F.struct(F.xxhash64("node", F.lit(turn)).alias("p"), F.col("node").alias("at"))
        moves = written(near.select("node", F.least("best", own)["at"].alias("to")), "moves")
        to_a = moves.select(F.col("node").alias("a"), F.col("to").alias("x"))
        to_b = moves.select(F.col("node").alias("b"), F.col("to").alias("y"))
        moved = edges.join(to_a, "a").join(to_b, "b").where("x != y").select(F.least("x", "y").alias("a"), F.greatest("x", "y").alias("b")).distinct()
        moved = written(moved, "links")
        if places is None:
            now = moves.select("node", F.col("to").alias("root"))
        else:
            step = moves.select(F.col("node").alias("root"), "to")
            now = written(places.join(step, "root", "left").select("node", F.coalesce("to", "root").alias("root")), "places")
            drop_written(places)
            drop_written(moves)
        drop_written(edges)
        edges, places = moved, now
    else:
        if not edges.isEmpty():
            raise RuntimeError("components did not settle")
    if places is None:
        return edges.select(F.col("a").alias("node"), F.col("b").alias("root"))
    return places
