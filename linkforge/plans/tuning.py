"""Choosing the number of sampled bits by estimated cost."""

from __future__ import annotations

from pyspark.sql import DataFrame
from pyspark.sql import functions as F

from linkforge.plans import bitlsh
from linkforge.plans.rules import distance
from linkforge.plans.sizing import SizePlan, sampled


def choose_k(va: DataFrame, vb: DataFrame, plan: SizePlan, theta: int, grid=(20, 25, 30, 35, 40), sample: int = 400, row_cost: float = 1.0, pair_cost: float = 0.2, delta: float = 0.1) -> DataFrame:
    """(k, tables, rows, pairs, cost): index rows and expected raw pairs of each K, from the distances of sampled pairs.

    `sample` records a side are a documented bound of the cost model's input; linkage itself uses all records.
    """
    n_a, n_b = va.count(), vb.count()
    pick = lambda v, n, x: sampled(v, min(1.0, sample / max(1, n)), 3).select(*(F.col(f"v{w}").alias(f"{x}{w}") for w in range(plan.words)))
    drawn = pick(va, n_a, "a").crossJoin(pick(vb, n_b, "b"))
    found = {r["u"]: r["n"] for r in drawn.groupBy(distance(plan).alias("u")).agg(F.count(F.lit(1)).alias("n")).collect()}
    scale = n_a * n_b / max(1, sum(found.values()))
    rows = []
    for k in grid:
        tables = bitlsh.table_count(bitlsh.table_prob(theta, plan.width, k), delta)
        pairs = scale * sum(n * tables * (1 - u / plan.width) ** k for u, n in found.items())
        rows.append((k, tables, (n_a + n_b) * tables, round(pairs, 3), round(row_cost * (n_a + n_b) * tables + pair_cost * pairs, 3)))
    return va.sparkSession.createDataFrame(rows, "k int, tables int, rows long, pairs double, cost double")
