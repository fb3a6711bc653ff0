"""Connected components of an edge list, by alternating star contractions.

Each half step replaces the edges at a node by edges to the smallest neighbour; after a few rounds every
component is a star around its smallest node. A round is two aggregations with map-side combine and two
equi-joins against one row a node, so a hub's edges are spread by the skew join and nothing is collected.
"""

from __future__ import annotations

from pyspark.sql import DataFrame
from pyspark.sql import functions as F

from linkforge.session import materialize


def _digest(edges: DataFrame) -> tuple:
    row = edges.agg(F.count(F.lit(1)).alias("n"), F.sum(F.xxhash64("u", "v").cast("decimal(38,0)")).alias("s")).first()
    return row["n"], row["s"]


def connected_components(edges: DataFrame, a: str, b: str) -> DataFrame:
    """(node, component): component is the smallest node reachable. Nodes without an edge are not listed; self loops and nulls are ignored."""
    e = (
        edges.select(F.col(a).alias("_a"), F.col(b).alias("_b"))
        .filter("_a is not null and _b is not null and _a != _b")
        .select(F.greatest("_a", "_b").alias("u"), F.least("_a", "_b").alias("v"))
    )
    e = materialize(e.distinct(), "components")
    seen = _digest(e)
    while seen[0]:
        both = e.unionByName(e.select(F.col("v").alias("u"), F.col("u").alias("v")))
        low = both.groupBy("u").agg(F.min("v").alias("m")).select("u", F.least("u", "m").alias("m"))
        large = both.join(low, "u").filter("v > u and v != m").select(F.col("v").alias("u"), F.col("m").alias("v")).distinct()
        low = large.groupBy("u").agg(F.min("v").alias("m"))
        small = large.join(low, "u").select(F.explode(F.array(F.struct("u", F.col("m").alias("v")), F.struct(F.col("v").alias("u"), F.col("m").alias("v")))).alias("e")).select("e.*").filter("u != v").distinct()
        e = materialize(small, "components")
        now = _digest(e)
        if now == seen:
            break
        seen = now
    return e.select(F.col("u").alias("node"), F.col("v").alias("component")).unionByName(e.select(F.col("v").alias("node"), F.col("v").alias("component")).distinct())
