"""All-pairs baselines: quadratic, for truth on small sets and as an upper bound of any blocking's recall."""

from __future__ import annotations

from pyspark.sql import DataFrame
from pyspark.sql import functions as F

from linkforge.functions.normalize import FIELDS
from linkforge.operators.linkage import candidates, classify
from linkforge.plans.bitlsh import Table
from linkforge.plans.rulelsh import BlockPlan
from linkforge.plans.rules import RecordWithin, Rule
from linkforge.plans.sizing import SizePlan


def similar_pairs(a: DataFrame, b: DataFrame, thetas: tuple[int, ...], fields=FIELDS) -> DataFrame:
    """(id_a, id_b) of pairs whose every field is within its edit distance. Lengths are compared first; the banded
    levenshtein gives -1 beyond its threshold."""
    left = a.select(F.col("id").alias("id_a"), *(F.col(f).alias(f"{f}_a") for f in fields))
    right = b.select(F.col("id").alias("id_b"), *(F.col(f).alias(f"{f}_b") for f in fields))
    near = F.lit(True)
    for f, t in zip(fields, thetas, strict=True):
        near &= F.abs(F.length(f"{f}_a") - F.length(f"{f}_b")) <= t
    for f, t in zip(fields, thetas, strict=True):
        near &= F.levenshtein(f"{f}_a", f"{f}_b", t) >= 0
    return left.crossJoin(right).filter(near).select("id_a", "id_b")


def hamming_pairs(va: DataFrame, vb: DataFrame, plan: SizePlan, rule: Rule) -> DataFrame:
    """Matched pairs of all pairs of vectors.

    Under a bound on the whole vectors' distance the bits are cut into one part more than may differ: a pair within it agrees in one part
    at least, so a join on the parts loses none. Other rules compare every pair.
    """
    if isinstance(rule, RecordWithin) and rule.theta < plan.width:
        parts = int(rule.theta) + 1
        cut = BlockPlan((tuple(Table(0, k, plan.mask(list(range(k, plan.width, parts)))) for k in range(parts)),))
        return classify(candidates(va, vb, cut), plan, rule).filter("matched")
    left = va.select(F.col("id").alias("id_a"), *(F.col(f"v{w}").alias(f"a{w}") for w in range(plan.words)))
    right = vb.select(F.col("id").alias("id_b"), *(F.col(f"v{w}").alias(f"b{w}") for w in range(plan.words)))
    return classify(left.crossJoin(right).filter(rule.to_column(plan)), plan, rule)


def length_window(a: DataFrame, b: DataFrame, field: str, theta: int, bin_width: int = 4, salt: int = 16) -> DataFrame:
    """(id_a, id_b) of pairs whose field lengths differ by theta at most: an equi-join on length bins, each A row in
    the bins its window touches, and the range as a filter. Bins are few and hot: A's rows of one are spread over `salt`
    keys and B's repeated for each."""
    left = a.select(F.col("id").alias("id_a"), F.length(field).alias("n_a"), F.pmod(F.xxhash64("id"), F.lit(salt)).cast("int").alias("salt"))
    left = left.withColumn("bin", F.explode(F.sequence(F.floor((F.col("n_a") - theta) / bin_width), F.floor((F.col("n_a") + theta) / bin_width))))
    right = b.select(F.col("id").alias("id_b"), F.length(field).alias("n_b")).withColumn("bin", F.floor(F.col("n_b") / bin_width))
    right = right.withColumn("salt", F.explode(F.sequence(F.lit(0), F.lit(salt - 1))))
    return left.join(right, ["bin", "salt"]).filter(F.abs(F.col("n_a") - F.col("n_b")) <= theta).select("id_a", "id_b")


def length_window_count(a: DataFrame, b: DataFrame, field: str, theta: int) -> DataFrame:
    """(n) of the pairs that length_window() gives: lengths are counted before they are joined, so a common length is one row a side."""
    left = a.groupBy(F.length(field).alias("n_a")).agg(F.count(F.lit(1)).alias("c_a"))
    left = left.withColumn("n_b", F.explode(F.sequence(F.col("n_a") - theta, F.col("n_a") + theta)))
    right = b.groupBy(F.length(field).alias("n_b")).agg(F.count(F.lit(1)).alias("c_b"))
    return left.join(right, "n_b").agg(F.sum(F.col("c_a") * F.col("c_b")).alias("n"))
