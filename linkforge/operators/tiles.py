"""Matched pairs of plans whose buckets hold many more pairs than match: pairs are compared where they meet, and only matches leave.

A bucket is cut into tiles, each some rows of A against some of B, which are compared as arrays. What is shuffled are a record's rows in its
tables, so disk grows with records and work with pairs.
"""

from __future__ import annotations

from collections.abc import Callable, Iterator

import numpy as np
import pyarrow as pa
from pyspark.sql import DataFrame
from pyspark.sql import functions as F

from linkforge.operators.linkage import _indexed
from linkforge.plans.bitlsh import Table
from linkforge.plans.rulelsh import BlockPlan
from linkforge.plans.rules import And, Not, Or, RecordWithin, Rule, Within
from linkforge.plans.sizing import WORD, SizePlan
from linkforge.session import materialize

#: The most rows of a side in a tile, pairs compared at once, pairs a task should have, and rows of a batch that leaves.
SIDE, AT_ONCE, A_TASK, BATCH = 8_192, 131_072, 200_000_000, 200_000


def holds(rule: Rule, distance: Callable[[Rule], np.ndarray]) -> np.ndarray:
    """Whether pairs satisfy a rule, by their distances for each threshold."""
    if isinstance(rule, Not):
        return ~holds(rule.part, distance)
    if isinstance(rule, (And, Or)):
        out = holds(rule.parts[0], distance)
        for part in rule.parts[1:]:
            (np.logical_and if isinstance(rule, And) else np.logical_or)(out, holds(part, distance), out=out)
        return out
    return distance(rule) <= rule.theta


def _thresholds(rule: Rule) -> list[Rule]:
    if isinstance(rule, Not):
        return _thresholds(rule.part)
    if isinstance(rule, (And, Or)):
        return [x for p in rule.parts for x in _thresholds(p)]
    if not isinstance(rule, (Within, RecordWithin)):
        raise TypeError(rule)
    return [rule]


def _runs(mask: int) -> list[tuple[int, int]]:
    """(first, length) of the runs of bits set in a word."""
    out = []
    while mask:
        first = (mask & -mask).bit_length() - 1
        length = ((mask >> first) + 1 & ~(mask >> first)).bit_length() - 1
        out.append((first, length))
        mask &= ~((1 << length) - 1 << first)
    return out


def _packed(words: list[np.ndarray], masks: list[int]) -> list[np.ndarray]:
    """The bits in the masks side by side, in as few and as narrow words as they need."""
    out, free = [], 0
    left = sum(m.bit_count() for m in masks)
    for word, mask in zip(words, masks, strict=True):
        for first, length in _runs(mask):
            if length > free:
                free = next(n for n in (8, 16, 32, 64) if n >= left or n == 64)
                out.append(np.zeros(len(word), f"<u{free // 8}"))
            kind = out[-1].dtype.type
            out[-1] <<= kind(length) if length < 8 * out[-1].itemsize else kind(0)
            out[-1] |= (word >> first & (1 << length) - 1).astype(kind)
            free, left = free - length, left - length
    return out or [np.zeros(len(words[0]), np.uint8)]


def _meet(table: Table, x: list[np.ndarray]) -> np.ndarray:
    same = [word & mask == 0 for word, mask in zip(x, table.words, strict=True) if mask]
    return np.all(same, axis=0) if len(same) > 1 else same[0] if same else np.ones(len(x[0]), bool)


def _tiles(batches: Iterator[pa.RecordBatch]) -> Iterator[tuple[int, list[np.ndarray]]]:
    """(table, columns b, id, v0..) of each run of equal (t, h, p, q)."""
    held, key = [], None
    for batch in batches:
        keys, rest = [[c.to_numpy(zero_copy_only=False) for c in part] for part in (batch.columns[:4], batch.columns[4:])]
        cuts = np.flatnonzero(np.any([np.diff(k) != 0 for k in keys], axis=0)) + 1
        for lo, hi in zip([0, *cuts], [*cuts, batch.num_rows], strict=True):
            if lo < hi:
                now = tuple(k[lo] for k in keys)
                if held and now != key:
                    yield int(key[0]), [np.concatenate(c) for c in zip(*held, strict=True)]
                    held = []
                key = now
                held.append([c[lo:hi] for c in rest])
    if held:
        yield int(key[0]), [np.concatenate(c) for c in zip(*held, strict=True)]


def _compare(plan: SizePlan, block: BlockPlan, rule: Rule):
    tables = block.tables()

    def wanted(t: int, x: list[np.ndarray]) -> np.ndarray:
        """Of pairs that match and meet in table t: those that meet in none before, and in the plan's other structures as it asks."""
        good = np.ones(len(x[0]), bool)
        for u in tables[:t]:
            good &= ~_meet(u, x)
        for group in block.required:
            good &= np.any([_meet(u, x) for s in group for u in s], axis=0)
        for s in block.forbidden:
            good &= ~np.any([_meet(u, x) for u in s], axis=0)
        return good

    leaves, every = _thresholds(rule), [(1 << WORD) - 1] * plan.words
    kind = np.uint8 if plan.width < 256 else np.uint16

    def matches(t: int, columns: list[np.ndarray]) -> Iterator[tuple[np.ndarray, np.ndarray]]:
        of_b, ids, *words = columns
        keys = np.stack([w & m for w, m in zip(words, tables[t].words, strict=True)], axis=1)
        for key in keys[:1] if (keys == keys[0]).all() else np.unique(keys, axis=0):  # one key but for equal hashes
            here = (keys == key).all(axis=1)
            yield from compared(t, ids, words, np.flatnonzero(here & ~of_b), np.flatnonzero(here & of_b))

    def compared(t: int, ids: np.ndarray, words: list[np.ndarray], left: np.ndarray, right: np.ndarray) -> Iterator[tuple[np.ndarray, np.ndarray]]:
        """Pairs of one key, whose bits they share: distances are of the others."""
        if not len(left) or not len(right):
            return
        sides = {}
        for leaf in leaves:
            masks = [m & ~u for m, u in zip(plan.attribute_mask(leaf.attr) if isinstance(leaf, Within) else every, tables[t].words, strict=True)]
            sides[leaf] = list(zip(*(_packed([w[rows] for w in words], masks) for rows in (left, right)), strict=True))
        b = [w[right] for w in words]
        step = min(len(left), max(1, AT_ONCE // len(right)))
        room = {leaf: [(np.empty((step, len(right)), y.dtype), np.empty((step, len(right)), np.uint8)) for _, y in sides[leaf]] for leaf in leaves}
        for at in range(0, len(left), step):
            rows = left[at : at + step]

            def distance(leaf: Rule, at: int = at, n: int = len(rows)) -> np.ndarray:
                counts = []
                for (x, y), (differ, count) in zip(sides[leaf], room[leaf], strict=True):
                    counts.append(np.bitwise_count(np.bitwise_xor(x[at : at + step, None], y, out=differ[:n]), out=count[:n]))
                return counts[0] if len(counts) == 1 else np.sum(counts, axis=0, dtype=kind)

            match = holds(rule, distance)
            each = np.count_nonzero(match, axis=1)
            j = np.flatnonzero(match) - np.repeat(np.arange(len(rows)) * len(right), each)
            good = wanted(t, [np.repeat(w[rows], each) ^ o[j] for w, o in zip(words, b, strict=True)])
            yield np.repeat(ids[rows], each)[good], ids[right[j[good]]]

    def run(batches: Iterator[pa.RecordBatch]) -> Iterator[pa.RecordBatch]:
        out, n = [], 0
        leaving = lambda: pa.record_batch([pa.array(np.concatenate(c)) for c in zip(*out, strict=True)], names=["id_a", "id_b"])
        for t, columns in _tiles(batches):
            for pair in matches(t, columns):
                out.append(pair)
                n += len(pair[0])
                if n >= BATCH:
                    yield leaving()
                    out, n = [], 0
        if n:
            yield leaving()

    return run


def matched_pairs(a: DataFrame, b: DataFrame, plan: SizePlan, block: BlockPlan, rule: Rule, side: int = SIDE) -> DataFrame:
    """(id_a, id_b) of the candidates of two sets of vectors that satisfy the rule, each pair once: in the first table in which it meets."""
    spark, tables = a.sparkSession, block.tables()
    words = plan.word_names()
    rows = None
    for v, of_b in ((a, False), (b, True)):
        own = _indexed(v, tables, "x").select("t", "h", F.lit(of_b).alias("b"), F.col("id_x").alias("id"), *(F.col(f"x{w[1:]}").alias(w) for w in words))
        rows = own if rows is None else rows.unionByName(own)
    sizes = rows.groupBy("t", "h").agg(F.count_if(~F.col("b")).alias("na"), F.count_if("b").alias("nb")).filter("na > 0 and nb > 0")
    sizes = materialize(sizes, "sizes", free=True)
    pairs = sizes.agg(F.sum(F.col("na").cast("double") * F.col("nb"))).first()[0] or 0.0
    tasks = max(int(spark.conf.get("spark.sql.shuffle.partitions")), 3 * spark.sparkContext.defaultParallelism, min(10_000, int(pairs / A_TASK)))
    large = F.broadcast(sizes.filter((F.col("na") > side) | (F.col("nb") > side)))
    blocks = lambda n: F.coalesce(F.ceil(F.col(n) / side), F.lit(1)).cast("int")
    dealt = rows.join(large, ["t", "h"], "left").withColumns({"parts": F.when(F.col("b"), blocks("nb")).otherwise(blocks("na")), "others": F.when(F.col("b"), blocks("na")).otherwise(blocks("nb"))})
    dealt = dealt.withColumn("own", F.pmod(F.xxhash64("id"), F.col("parts")).cast("int")).withColumn("other", F.explode(F.sequence(F.lit(0), F.col("others") - 1)))
    p, q = F.when(F.col("b"), F.col("other")).otherwise(F.col("own")), F.when(F.col("b"), F.col("own")).otherwise(F.col("other"))
    tiled = dealt.select("t", "h", p.alias("p"), q.alias("q"), "b", "id", *words).repartition(tasks, "t", "h", "p", "q").sortWithinPartitions("t", "h", "p", "q")
    return tiled.mapInArrow(_compare(plan, block, rule), "id_a long, id_b long")
