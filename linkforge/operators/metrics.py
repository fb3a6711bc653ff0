"""Accuracy and cost measures."""

from __future__ import annotations

import math
import time

from pyspark.sql import DataFrame
from pyspark.sql import functions as F

from linkforge.plans.bitlsh import Table
from linkforge.session import freeing_shuffles


def true_found(found: DataFrame, truth: DataFrame) -> DataFrame:
    return truth.join(found.select("id_a", "id_b"), ["id_a", "id_b"], "left_semi")


def missed(found: DataFrame, truth: DataFrame) -> DataFrame:
    return truth.join(found.select("id_a", "id_b"), ["id_a", "id_b"], "left_anti")


def quality(found: DataFrame, truth: DataFrame, cand: DataFrame, a: DataFrame, b: DataFrame, method: str, scheme: str) -> DataFrame:
    """(method, scheme, n_true, n_cand, n_found, pc, pq, rr) in one row. found is a subset of cand's pairs; counts of
    A x B are decimals, since they pass a long."""
    count = lambda df, name: df.agg(F.count(F.lit(1)).alias(name))
    row = count(truth, "n_true").crossJoin(count(cand, "n_cand")).crossJoin(count(true_found(found, truth), "n_found")).crossJoin(count(a, "n_a")).crossJoin(count(b, "n_b"))
    return row.select(
        F.lit(method).alias("method"), F.lit(scheme).alias("scheme"), "n_true", "n_cand", "n_found",
        F.round(F.col("n_found") / F.nullif(F.col("n_true"), F.lit(0)), 6).alias("pc"), F.round(F.col("n_found") / F.nullif(F.col("n_cand"), F.lit(0)), 6).alias("pq"),
        F.round(1 - F.col("n_cand").cast("double") / F.nullif(F.col("n_a").cast("decimal(19,0)") * F.col("n_b").cast("decimal(19,0)"), F.lit(0).cast("decimal(38,0)")).cast("double"), 6).alias("rr"),
    )


def bucket_stats(keys: DataFrame) -> DataFrame:
    """(s, l, buckets, largest, mean, pairs) per table of block keys: sizes first, then a summary of the sizes."""
    cols = ["s", "l", *[c for c in keys.columns if c[0] == "k" and c[1:].isdigit()]]
    sizes = keys.groupBy(*cols).agg(F.count(F.lit(1)).alias("n"))
    return sizes.groupBy("s", "l").agg(F.count(F.lit(1)).alias("buckets"), F.max("n").alias("largest"), F.round(F.avg("n"), 6).alias("mean"), F.sum((F.col("n") * (F.col("n") - 1) / 2).cast("long")).alias("pairs"))


def distance_histogram(pairs: DataFrame) -> DataFrame:
    d = [F.col(c) for c in pairs.columns if c[0] == "d" and c[1:].isdigit()]
    return pairs.groupBy(sum(d[1:], d[0]).alias("dist")).agg(F.count(F.lit(1)).alias("n"))


def guarantee(n_true: int, n_found: int, delta: float = 0.1, sigmas: float = 4) -> bool:
    """Whether so many found of so many true pairs within the threshold agree with a chance of 1 - delta at least."""
    return n_found >= n_true * (1 - delta) - sigmas * math.sqrt(n_true * delta * (1 - delta))


def embedding_bits(plan) -> dict[str, int]:
    """Bits of a record: full-length vectors (over the 26 letters) and compact ones."""
    return {"sparse": len(plan.attributes) * 26**plan.q, "compact": plan.width}


def index_rows(n_records: int, masks: list[Table]) -> int:
    return n_records * len(masks)


def timed(df: DataFrame) -> float:
    """Seconds to compute all of df, written nowhere; Spark is asked to delete its shuffle files then."""
    began = time.perf_counter()
    with freeing_shuffles(df.sparkSession):
        df.write.format("noop").mode("overwrite").save()
    return time.perf_counter() - began
