"""MinHash blocking of one gram set a record, with early removal of matched records."""

from __future__ import annotations

import random

from pyspark.sql import Column, DataFrame
from pyspark.sql import functions as F

from linkforge.functions.normalize import FIELDS
from linkforge.functions.qgram import gram_set
from linkforge.operators.compact import gram_words, looked_up
from linkforge.plans.sizing import WORD, P, draw_affine
from linkforge.session import materialize

#: Base hashes a table, tables and thresholds of the two schemes.
K, TABLES, THETA = 5, {"PL": 30, "PH": 90}, {"PL": 0.35, "PH": 0.45}
UNIVERSE = 27**2


def record_set(records: DataFrame, keep: tuple[str, ...] = ("id",)) -> DataFrame:
    """(id, grams): all fields' grams in one set, which mixes equal grams of different fields."""
    return records.select(*keep, F.array_distinct(F.concat(*(gram_set(f, 2, "AZ_") for f in FIELDS))).alias("grams"))


def permutations(k: int = K, tables: int = 30, seed: int = 41) -> list[list[tuple[int, int]]]:
    rng = random.Random(seed)
    return [[draw_affine(rng) for _ in range(k)] for _ in range(tables)]


def _permuted(grams: Column, a: int, b: int) -> Column:
    return F.transform(grams, lambda x: (x * a + b) % P)


def table_key(grams: Column, perms: list[tuple[int, int]], max_probe: int | None = None, unique: Column | None = None) -> Column:
    """The smallest gram under each permutation, as one array. With max_probe only so many leading places of a permutation
    are looked at: a record without a gram there gets a key of its own."""
    out = []
    for a, b in perms:
        low = F.array_min(_permuted(grams, a, b))
        out.append(low if max_probe is None else F.when(low <= P * max_probe // UNIVERSE, low).otherwise(-unique - 1))
    return F.array(*out)


def signatures(records: DataFrame, k: int = K, tables: int = 30, seed: int = 41) -> DataFrame:
    """(id, l, key) rows."""
    sets = record_set(records).filter(F.size("grams") > 0)
    keys = [F.struct(F.lit(n).alias("l"), F.array_join(table_key(F.col("grams"), p), ",").alias("key")) for n, p in enumerate(permutations(k, tables, seed))]
    return sets.select("id", F.explode(F.array(*keys)).alias("x")).select("id", "x.*")


#: Bits of a gram set as words: numbers from -28 (grams of letters outside the alphabet have negative ones) to 728.
LOWEST = -28
SET_WORDS = -(-(UNIVERSE - LOWEST) // WORD)


def set_words(grams: Column, letter: str) -> list[Column]:
    """A gram set as columns of bits, so that a pair's distance is a few ANDs and bit counts inside generated code."""
    moved = F.transform(grams, lambda g: (g - LOWEST).cast("int"))
    tables = gram_words(lambda p: [p], UNIVERSE - LOWEST, 0, UNIVERSE - LOWEST - 1)
    return [looked_up(moved, t).alias(f"{letter}{w}") for w, t in tables.items()]


def words_distance() -> Column:
    """Jaccard distance of columns a0.. and b0..; two empty sets are at distance 0."""
    both, either = (sum((F.bit_count(op(F.col(f"a{w}"), F.col(f"b{w}"))) for w in range(SET_WORDS)), F.lit(0)) for op in (Column.bitwiseAND, Column.bitwiseOR))
    return F.when(either == 0, 0.0).otherwise(1 - both / either)


def _leavers(events: DataFrame) -> tuple[DataFrame, DataFrame]:
    """(id_a, gone) and (id_b, gone): the table after which a record leaves, of (id_a, id_b, l) matches of records while they are there.

    A match whose table is the first one of all matches left of both its records is real; both records leave after it, and what
    they have in later tables is void. Repeated until no match is left, which takes as many rounds as matches hang on one another.
    """
    left, out = materialize(events, "events"), None
    while out is None or not left.isEmpty():
        first = left.join(left.groupBy("id_a").agg(F.min("l").alias("la")), "id_a").join(left.groupBy("id_b").agg(F.min("l").alias("lb")), "id_b")
        real = materialize(first.filter("l = la and l = lb").select("id_a", "id_b", "l"), "events")
        out = real if out is None else out.unionByName(real)
        gone_a, gone_b = (real.groupBy(c).agg(F.min("l").alias(f"g{c}")) for c in ("id_a", "id_b"))
        open_ = left.join(real, ["id_a", "id_b", "l"], "left_anti").join(gone_a, "id_a", "left").join(gone_b, "id_b", "left")
        left = materialize(open_.filter("l <= coalesce(gid_a, l) and l <= coalesce(gid_b, l)").select("id_a", "id_b", "l"), "events")
    return tuple(out.groupBy(c).agg(F.min("l").alias("gone")) for c in ("id_a", "id_b"))


def link(a: DataFrame, b: DataFrame, k: int = K, tables: int = 30, theta: float = 0.35, prune: bool = True, max_probe: int | None = None, seed: int = 41, wave: int = 10) -> tuple[DataFrame, DataFrame]:
    """(matched pairs, candidate pairs), (id_a, id_b, jaccard) each.

    With prune, the records of a table's matches leave the tables after it. Tables are joined `wave` at a time; which pairs would not
    have met had the tables been taken one by one is found from the wave's matches alone. Without it all tables are one wave.
    """
    sets = lambda df, i, letter: materialize(record_set(df).filter(F.size("grams") > 0).select(F.col("id").alias(i), "grams", *set_words(F.col("grams"), letter)), "sets")
    left, right = sets(a, "id_a", "a"), sets(b, "id_b", "b")
    numbered = list(enumerate(permutations(k, tables, seed)))

    def keyed(df: DataFrame, i: str, part: list) -> DataFrame:
        keys = F.array(*(F.struct(F.lit(n).alias("l"), table_key(F.col("grams"), p, max_probe, F.col(i)).alias("key")) for n, p in part))
        kept = [c for c in df.columns if c != "grams"]
        return df.select(*kept, F.explode(keys).alias("x")).select(*kept, "x.l", "x.key")

    if not prune:
        wave = tables
    matched, cand = None, None
    for at in range(0, tables, wave):
        part = numbered[at : at + wave]
        met = keyed(left, "id_a", part).join(keyed(right, "id_b", part), ["l", "key"]).select("id_a", "id_b", "l", words_distance().alias("jaccard"))
        if not prune:
            cand = met.groupBy("id_a", "id_b").agg(F.min("jaccard").alias("jaccard"))
            return cand.filter(F.col("jaccard") <= theta), cand
        met = materialize(met, "met")
        gone_a, gone_b = (materialize(g, "gone") for g in _leavers(met.filter(F.col("jaccard") <= theta).select("id_a", "id_b", "l")))
        there = met.join(gone_a.withColumnRenamed("gone", "ua"), "id_a", "left").join(gone_b.withColumnRenamed("gone", "ub"), "id_b", "left").filter("l <= coalesce(ua, l) and l <= coalesce(ub, l)")
        now = there.select("id_a", "id_b", "jaccard").distinct()
        cand = now if cand is None else cand.unionByName(now)
        left, right = left.join(gone_a, "id_a", "left_anti"), right.join(gone_b, "id_b", "left_anti")
        if at + wave < tables:
            left, right = materialize(left, "sets"), materialize(right, "sets")
    cand = cand.dropDuplicates(["id_a", "id_b"])
    return cand.filter(F.col("jaccard") <= theta), cand
