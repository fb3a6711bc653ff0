"""Bit sampling of full-length gram vectors: most sampled positions are 0, so buckets are few and overfull."""

from __future__ import annotations

import random

from pyspark.sql import DataFrame
from pyspark.sql import functions as F

from linkforge.functions.normalize import FIELDS
from linkforge.functions.qgram import gram_set, record_grams, sparse_distance

SIZE = 27**2


def draw_positions(k: int = 30, tables: int = 6, seed: int = 53, n_fields: int = 4) -> list[list[int]]:
    rng = random.Random(seed)
    return [sorted({rng.randrange(n_fields * SIZE) for _ in range(k)}) for _ in range(tables)]


def block_keys(records: DataFrame, k: int = 30, tables: int = 6, seed: int = 53) -> DataFrame:
    """(id, l, key): which of a table's sampled positions are set."""
    grams = records.select("id", record_grams([gram_set(f, 2, "AZ_") for f in FIELDS]).alias("g"))
    keys = [F.struct(F.lit(n).alias("l"), F.array_join(F.array_sort(F.array_intersect("g", F.array(*(F.lit(x).cast("long") for x in p)))), ",").alias("key")) for n, p in enumerate(draw_positions(k, tables, seed))]
    return grams.select("id", F.explode(F.array(*keys)).alias("x")).select("id", "x.*")


def bucket_stats(keys: DataFrame) -> DataFrame:
    sizes = keys.groupBy("l", "key").agg(F.count(F.lit(1)).alias("n"))
    return sizes.groupBy("l").agg(F.count(F.lit(1)).alias("buckets"), F.max("n").alias("largest"), F.round(F.avg("n"), 6).alias("mean"))


def link(a: DataFrame, b: DataFrame, k: int = 30, tables: int = 6, seed: int = 53, theta: int = 4) -> DataFrame:
    """(id_a, id_b, matched): candidate pairs, each from the first table it meets in, decided on all keys of both, and whether their
    vectors differ in theta positions at most. Buckets are overfull by nature: expect about all pairs."""

    def keyed(df: DataFrame, i: str, g: str, all_: str) -> DataFrame:
        grams = df.select(F.col("id").alias(i), record_grams([gram_set(f, 2, "AZ_") for f in FIELDS]).alias(g))
        keys = [F.hash(F.array_sort(F.array_intersect(g, F.array(*(F.lit(x).cast("long") for x in p))))) for p in draw_positions(k, tables, seed)]
        return grams.select(i, g, F.array(*keys).alias(all_)).select(i, g, all_, F.posexplode(all_).alias("l", "key"))

    pairs = keyed(a, "id_a", "ga", "ka").join(keyed(b, "id_b", "gb", "kb"), ["l", "key"])
    first = pairs.filter(F.array_position(F.zip_with("ka", "kb", lambda x, y: x == y), F.lit(True)) == F.col("l") + 1)

    return first.select("id_a", "id_b", (sparse_distance(F.col("ga"), F.col("gb")) <= theta).alias("matched"))
