"""Metamodel trees and the distance of two types: path length over the tree's longest path."""

from __future__ import annotations

from pyspark.sql import DataFrame, SparkSession
from pyspark.sql import functions as F

from ..schema import METAMODEL

#: Trees of the five graph kinds, as (type, parent): fixed values.
TREES = {
    "commerce": [
        ("Element", None), ("Container", "Element"), ("Account", "Container"), ("Purchase", "Container"), ("Unit", "Element"), ("Item", "Unit"),
        ("Bulk", "Item"), ("LARGE", "Bulk"), ("STANDARD", "Bulk"), ("Compact", "Item"), ("SMALL", "Compact"), ("MEDIUM", "Compact"),
        ("Offer", "Item"), ("ECONOMY", "Offer"), ("PROMO", "Offer"), ("Reference", "Element"), ("Product", "Reference"), ("Vendor", "Reference"),
    ],
    "web": [
        ("Element", None), ("Container", "Element"), ("Page", "Container"), ("Section", "Container"), ("Nav", "Section"), ("Ad", "Section"), ("Article", "Section"),
        ("Footer", "Section"), ("Unit", "Element"), ("Text", "Unit"), ("Heading", "Text"), ("Paragraph", "Text"), ("Link", "Unit"), ("Anchor", "Link"), ("Reference", "Element"), ("Target", "Reference"),
    ],
    "chat": [("Element", None), ("Thread", "Element"), ("Turn", "Element"), ("user", "Turn"), ("assistant", "Turn"), ("system", "Turn")],
    "session": [("Element", None), ("Passive", "Element"), ("view", "Passive"), ("click", "Passive"), ("Active", "Element"), ("signup", "Active"), ("purchase", "Active"), ("Fault", "Element"), ("error", "Fault")],
    "text": [("Element", None), ("Doc", "Element"), ("Line", "Element"), *[(f"doc_{x}", "Doc") for x in ("en", "de", "fr", "es")], *[(f"line_{x}", "Line") for x in ("en", "de", "fr", "es")]],
}


def closure(pairs: list[tuple[str, str | None]]) -> list[tuple[str, str | None, int, list[str]]]:
    """(type, parent, depth, path from the root) of a tree given as (type, parent); a cycle or a missing parent is an error."""
    parent = dict(pairs)
    out = []
    for t in parent:
        path, at = [], t
        while at is not None:
            if at in path or at not in parent:
                raise ValueError(f"{t} has no path to a root")
            path.append(at)
            at = parent[at]
        out.append((t, parent[t], len(path) - 1, path[::-1]))
    return out


def metamodel(spark: SparkSession, kind: str) -> DataFrame:
    return spark.createDataFrame(closure(TREES[kind]), METAMODEL)


def closure_sql(spark: SparkSession, kind: str) -> DataFrame:
    """metamodel() from (type, parent) rows by a recursive query."""
    return closure_of(spark.createDataFrame(TREES[kind], "type string, parent string"))


def closure_of(pairs: DataFrame) -> DataFrame:
    """(type, parent, depth, path from the root) of a tree in a table of (type, parent), by a recursive query."""
    return pairs.sparkSession.sql(
        """
        WITH RECURSIVE tree(type, parent, depth, path) AS (
          SELECT type, CAST(parent AS STRING), 0, array(type) FROM {pairs} AS pairs WHERE parent IS NULL
          UNION ALL
          SELECT pairs.type, CAST(pairs.parent AS STRING), tree.depth + 1, concat(tree.path, array(pairs.type))
          FROM {pairs} AS pairs JOIN tree ON pairs.parent = tree.type)
        SELECT type, parent, depth, path FROM tree""",
        pairs=pairs,
    )


def of_orders(orders: DataFrame) -> DataFrame:
    """(type, parent): the types of purchases that orders hold, by status and below it by priority."""
    rows = orders.where("o_orderstatus is not null and o_orderpriority is not null").select(F.concat(F.lit("S:"), "o_orderstatus").alias("status"), F.concat(F.lit("P:"), "o_orderstatus", F.lit("/"), "o_orderpriority").alias("priority")).distinct()
    root = orders.sparkSession.range(1).select(F.lit("Purchase").alias("type"), F.lit(None).cast("string").alias("parent"))
    return root.unionByName(rows.select(F.col("status").alias("type"), F.lit("Purchase").alias("parent")).distinct()).unionByName(rows.select(F.col("priority").alias("type"), F.col("status").alias("parent")))


def type_distance(meta: DataFrame) -> DataFrame:
    """(type_a, type_b, dist) of all pairs of a metamodel's types; the table has as many rows as types squared, for a tree of tens of types."""
    a = meta.select(F.col("type").alias("type_a"), F.col("path").alias("pa"))
    b = meta.select(F.col("type").alias("type_b"), F.col("path").alias("pb"))
    shared = F.size(F.filter(F.zip_with("pa", "pb", lambda x, y: F.coalesce(x == y, F.lit(False))), lambda x: x))
    pairs = a.crossJoin(F.broadcast(b)).withColumn("steps", F.size("pa") + F.size("pb") - 2 * shared)
    longest = pairs.agg(F.max("steps").alias("longest"))
    return pairs.crossJoin(F.broadcast(longest)).select("type_a", "type_b", F.when(F.col("longest") == 0, 0.0).otherwise(F.col("steps") / F.col("longest")).alias("dist"))


def distances(kind: str) -> dict[tuple[str, str], float]:
    """type_distance() of a built-in tree, in the driver."""
    rows = closure(TREES[kind])
    steps = {}
    for a, _, _, pa in rows:
        for b, _, _, pb in rows:
            same = sum(x == y for x, y in zip(pa, pb, strict=False))
            steps[a, b] = len(pa) + len(pb) - 2 * same
    longest = max(steps.values()) or 1
    return {k: v / longest for k, v in steps.items()}
