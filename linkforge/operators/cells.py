"""Candidates that are compared, classified and counted where they meet: only matches leave, and how many candidates don't match.

Records are dealt in blocks, and a cell is a block of A, a block of B and some of the tables: it finds those tables' buckets among its records and
goes through every pair of them. What is shuffled are records, a few times each, and not their rows in each table; a hot bucket is
spread over all blocks. Wide vectors, which fill many blocks, are dealt by their keys, table by table. A pair counts in the first table in
which it meets.
"""

from __future__ import annotations

import math
from collections.abc import Callable, Iterator
from itertools import chain

import numpy as np
import pyarrow as pa
from pyspark.sql import DataFrame
from pyspark.sql import functions as F

from linkforge.operators.tiles import holds
from linkforge.plans.rulelsh import BlockPlan
from linkforge.plans.rules import And, Rule, Within
from linkforge.plans.sizing import WORD, SizePlan
from linkforge.session import materialize

#: Bytes of a block's records, pairs compared at once, pairs of a bucket that is compared as a matrix, cells a core should have.
BLOCK, AT_ONCE, MATRIX, CELLS = 48_000_000, 32_768, 4_096, 3
#: The most words of vectors whose keys are tested on the words themselves; of wider ones the sampled bits are put side by side.
NARROW = 8
#: Tables tested one by one before pairs that met are left out; tables from which they are looked up, so many at a time, by digits of so many bits.
AT_A_TIME, LOOKED_UP, GROUP, DIGIT = 6, 12, 64, 12

#: The most bits of a key beside which a tile's number has room; the most rows of a side in a tile.
KEY, SIDE = 40, 16_384

Words = list[np.ndarray]


class _Pairs:
    """Pairs of rows of A and B, by position."""

    def __init__(self, n: int, rows: Callable[[np.ndarray], tuple[np.ndarray, np.ndarray]], every: Callable[[np.ndarray, np.ndarray], np.ndarray]):
        self.n, self.rows, self.every = n, rows, every

    def differ(self, x: np.ndarray, y: np.ndarray, at: np.ndarray | None) -> np.ndarray:
        """XOR of a word of A and one of B, of all pairs or of those at the positions."""
        if at is None:
            return self.every(x, y)
        i, j = self.rows(at)
        return x[i] ^ y[j]


def _buckets(x: np.ndarray, y: np.ndarray) -> tuple[np.ndarray, ...]:
    """(first and last row of A, of B) of the keys on both sides, which are sorted."""
    cut = lambda k: np.flatnonzero(np.concatenate(([True], k[1:] != k[:-1], [True])))
    cx, cy = cut(x), cut(y)
    ux, uy = x[cx[:-1]], y[cy[:-1]]
    at = np.minimum(np.searchsorted(uy, ux), len(uy) - 1)
    i = np.flatnonzero(uy[at] == ux)
    j = at[i]
    return cx[i], cx[i + 1], cy[j], cy[j + 1]


def _pairs(x: np.ndarray, y: np.ndarray) -> Iterator[_Pairs]:
    """The pairs with equal keys, some at a time: large buckets as matrices, small ones together."""
    a0, a1, b0, b1 = _buckets(x, y)
    sizes = (a1 - a0) * (b1 - b0)
    for k in np.flatnonzero(sizes >= MATRIX):
        for lo in range(b0[k], b1[k], AT_ONCE):
            hi = min(b1[k], lo + AT_ONCE)
            step = max(1, AT_ONCE // (hi - lo))
            for first in range(a0[k], a1[k], step):
                last = min(a1[k], first + step)
                rows = lambda at, first=first, lo=lo, m=hi - lo: (first + at // m, lo + at % m)
                yield _Pairs((last - first) * (hi - lo), rows, lambda p, q, s=slice(first, last), t=slice(lo, hi): np.bitwise_xor(p[s, None], q[None, t]).ravel())
    small = np.flatnonzero(sizes < MATRIX)
    if not len(small):
        return
    ends = np.cumsum(sizes[small])
    at = 0
    while at < len(small):  # whole buckets, of AT_ONCE pairs or a few more
        upto = min(len(small), int(np.searchsorted(ends, (ends[at - 1] if at else 0) + AT_ONCE)) + 1)
        k = small[at:upto]
        of_a = a1[k] - a0[k]
        i = np.arange(of_a.sum()) + np.repeat(a0[k] - np.cumsum(of_a) + of_a, of_a)  # every row of A in these buckets
        width, start = np.repeat(b1[k] - b0[k], of_a), np.repeat(b0[k], of_a)
        n = width.sum()
        j = np.arange(n) + np.repeat(start - np.cumsum(width) + width, width)
        i = np.repeat(i, width)
        yield _Pairs(int(n), lambda at, i=i, j=j: (i[at], j[at]), lambda p, q, i=i, j=j: p[i] ^ q[j])
        at = upto


def _side_by_side(words: Words, mask: tuple[int, ...]) -> np.ndarray:
    """The bits in a mask of 63 at most as one number, which no two keys share."""
    out = np.zeros(len(words[0]), np.int64)
    for w, m in zip(words, mask, strict=True):
        while m:
            bit = (m & -m).bit_length() - 1
            out <<= 1
            out |= w >> bit & 1
            m &= m - 1
    return out


def _mixed(words: Words, mask: tuple[int, ...]) -> np.ndarray:
    """A number of the key, which two keys may share."""
    out = np.zeros(len(words[0]), np.uint64)
    for w, m in zip(words, mask, strict=True):
        out = (out ^ (w & m).view(np.uint64)) * np.uint64(0x9E3779B97F4A7C15)
        out ^= out >> np.uint64(29)
    return out


class _Looked:
    """Whether pairs meet in one of up to 64 tables: each digit of a pair's XOR-ed words rules out the tables that sample a bit set in it."""

    def __init__(self, masks: list[tuple[int, ...]]):
        self.all = sum(1 << k for k in range(len(masks)))
        self.digits = []
        for w in range(len(masks[0])):
            for shift in range(0, WORD, DIGIT):
                out = np.zeros(1 << DIGIT, np.uint64)
                for bit in range(DIGIT):
                    ruled = sum(1 << k for k, m in enumerate(masks) if m[w] >> shift + bit & 1)
                    out[1 << bit : 2 << bit] = out[: 1 << bit] | np.uint64(ruled)
                if out.any():
                    self.digits.append((w, shift, out))

    def met(self, x: dict[int, np.ndarray], n: int, first: int) -> np.ndarray:
        """Of the first tables."""
        ruled = np.zeros(n, np.uint64)
        for w, shift, out in self.digits:
            ruled |= out[x[w] >> shift & (1 << DIGIT) - 1]
        return ~ruled & np.uint64(self.all & (1 << first) - 1) != 0


class _Cell:
    def __init__(self, plan: SizePlan, block: BlockPlan, rule: Rule | None):
        self.plan, self.block, self.rule = plan, block, rule
        self.tables = block.tables()
        groups = [[t for s in g for t in s] for g in block.required] + [list(s) for s in block.forbidden]
        every = [*self.tables, *chain.from_iterable(groups)]
        self.wide = plan.words > NARROW and all(sum(m.bit_count() for m in t.words) < 64 for t in every)
        #: The columns of a table's key and what of them counts.
        if self.wide:
            self.keyed = list(dict.fromkeys(t.words for t in every))
            place = {m: plan.words + k for k, m in enumerate(self.keyed)}
            test = lambda t: [(place[t.words], None)]
        else:
            self.keyed = []
            test = lambda t: [(w, m) for w, m in enumerate(t.words) if m]
        self.own = [test(t) for t in self.tables]
        self.required = [[test(t) for s in g for t in s] for g in block.required]
        self.forbidden = [[test(t) for t in s] for s in block.forbidden]
        self.looked: dict[tuple[int, int], _Looked] = {}
        #: Room that tests share.
        self.room, self.flags = [np.empty(0, np.int64)] * plan.words, np.empty(0, bool)

    def run(self, tables: range, ids_a: np.ndarray, a: Words, ids_b: np.ndarray, b: Words, tiles: tuple[np.ndarray, np.ndarray] | None = None) -> Iterator[tuple[np.ndarray, np.ndarray, int]]:
        """(id_a, id_b) of matches, and how many candidates there are, by table. With tiles, only rows of one tile are paired."""
        a, b = (x + [_side_by_side(x, m) for m in self.keyed] for x in (a, b))
        for t in tables:
            keys = [x[self.own[t][0][0]] if self.wide else _mixed(x, self.tables[t].words) for x in (a, b)]
            if tiles is not None:
                keys = [k | tile << KEY for k, tile in zip(keys, tiles, strict=True)]
            order = [np.argsort(k) for k in keys]
            left, right = ([c[o] for c in x] for x, o in zip((a, b), order, strict=True))
            n, found = 0, []
            for pairs in _pairs(keys[0][order[0]], keys[1][order[1]]):
                at, x = self.candidates(t, pairs, left, right)
                m = pairs.n if at is None else len(at)
                n += m
                if m and self.rule is not None:
                    i, j = pairs.rows(self.matches(pairs, at, x, left, right))
                    if len(i):
                        found.append((ids_a[order[0][i]], ids_b[order[1][j]]))
            yield *([np.concatenate(c) for c in zip(*found, strict=True)] if found else [ids_a[:0], ids_b[:0]]), n

    def lookup(self, tests: list, k: int) -> _Looked:
        """Of the tests from the k-th on."""
        if (id(tests), k) not in self.looked:
            self.looked[id(tests), k] = _Looked([tuple(dict(test).get(w, 0) for w in range(self.plan.words)) for test in tests[k : k + GROUP]])
        return self.looked[id(tests), k]

    def candidates(self, t: int, pairs: _Pairs, left: Words, right: Words) -> tuple[np.ndarray | None, dict[int, np.ndarray]]:
        """Positions of the pairs that meet in table t and in none before, and in the plan's other structures as it asks (None: all); their XOR-ed words."""
        x: dict[int, np.ndarray] = {}
        at = None

        def met(test: list, good: np.ndarray) -> None:
            """Sets good where a pair has the test's key in common."""
            n, total = len(good), None
            for (w, m), room in zip(test, self.room, strict=False):
                if w not in x:
                    x[w] = pairs.differ(left[w], right[w], at)
                now = x[w] if m is None else np.bitwise_and(x[w], m, out=room[:n])
                total = now if total is None else np.bitwise_or(total, now, out=total)
            np.logical_or(good, True if total is None else np.equal(total, 0, out=self.flags[:n]), out=good)

        def words() -> dict[int, np.ndarray]:
            for w in range(self.plan.words):
                if w not in x:
                    x[w] = pairs.differ(left[w], right[w], at)
            return x

        def any_met(tests: list) -> np.ndarray:
            n = pairs.n if at is None else len(at)
            if not self.wide and len(tests) > LOOKED_UP:
                good = np.zeros(n, bool)
                for k in range(0, len(tests), GROUP):
                    good |= self.lookup(tests, k).met(words(), n, GROUP)
                return good
            if n > len(self.flags):
                self.room, self.flags = [np.empty(n, np.int64) for _ in range(self.plan.words)], np.empty(n, bool)
            good = np.zeros(n, bool)
            for test in tests:
                met(test, good)
            return good

        def keep(good: np.ndarray) -> None:
            nonlocal at, x
            if not good.all():
                at = np.flatnonzero(good) if at is None else at[good]
                x = {w: c[good] for w, c in x.items()}

        if not self.wide:
            keep(any_met(self.own[t : t + 1]))
        k = 0
        while k < t:
            if at is not None and not len(at):
                return at, x
            if not self.wide and t - k > LOOKED_UP:
                keep(~self.lookup(self.own, k).met(words(), pairs.n if at is None else len(at), t - k))
                k += GROUP
            else:
                keep(~any_met(self.own[k : min(t, k + AT_A_TIME)]))
                k += AT_A_TIME
        for group in self.required:
            keep(any_met(group))
        for group in self.forbidden:
            keep(~any_met(group))
        return at, x

    def matches(self, pairs: _Pairs, at: np.ndarray | None, x: dict[int, np.ndarray], left: Words, right: Words) -> np.ndarray:
        """Positions of the pairs that satisfy the rule; an AND's parts are asked one after another, each of the pairs that passed before."""
        x = dict(x)
        masks = {leaf: self.plan.attribute_mask(leaf.attr) if isinstance(leaf, Within) else None for leaf in _leaves(self.rule)}

        def distance(leaf: Rule) -> np.ndarray:
            total = None
            for w in range(self.plan.words):
                if masks[leaf] is not None and not masks[leaf][w]:
                    continue
                if w not in x:
                    x[w] = pairs.differ(left[w], right[w], at)
                n = np.bitwise_count(x[w] if masks[leaf] is None else x[w] & masks[leaf][w])
                total = n.astype(np.uint16) if total is None else np.add(total, n, out=total)
            return total

        for part in self.rule.parts if isinstance(self.rule, And) else [self.rule]:
            good = holds(part, distance)
            at = np.flatnonzero(good) if at is None else at[good]
            x = {w: c[good] for w, c in x.items()}
            if not len(at):
                break
        return at


def _leaves(rule: Rule) -> list[Rule]:
    parts = getattr(rule, "parts", None) or ([rule.part] if hasattr(rule, "part") else None)
    return [rule] if parts is None else [x for p in parts for x in _leaves(p)]


def _cells(batches: Iterator[pa.RecordBatch]) -> Iterator[tuple[int, list[np.ndarray]]]:
    """(cell, columns b, id, v0..) of each run of a cell."""
    held, key = [], None
    for batch in batches:
        cells, *rest = (c.to_numpy(zero_copy_only=False) for c in batch.columns)
        cuts = np.flatnonzero(np.diff(cells)) + 1
        for lo, hi in zip([0, *cuts], [*cuts, batch.num_rows], strict=True):
            if lo < hi:
                if held and cells[lo] != key:
                    yield int(key), [np.concatenate(c) for c in zip(*held, strict=True)]
                    held = []
                key = cells[lo]
                held.append([c[lo:hi] for c in rest])
    if held:
        yield int(key), [np.concatenate(c) for c in zip(*held, strict=True)]


def shares(n_a: int, n_b: int, words: int, tables: int, cores: int) -> tuple[int, int, int]:
    """(blocks of A, blocks of B, groups of tables): blocks of bounded size, and cells for all cores, by groups of tables as far as there are tables."""
    rows = max(1, BLOCK // (8 * (words + 1)))
    p, q = max(1, math.ceil(n_a / rows)), max(1, math.ceil(n_b / rows))
    while p * q * tables < CELLS * cores:
        p, q = (p + 1, q) if p <= q else (p, q + 1)
    return p, q, min(tables, math.ceil(CELLS * cores / (p * q)))


def _rows(found: Iterator[tuple[np.ndarray, np.ndarray, int]]) -> Iterator[pa.RecordBatch]:
    names, other = ["id_a", "id_b", "n"], 0
    for id_a, id_b, n in found:
        other += n - len(id_a)
        if len(id_a):
            yield pa.record_batch([pa.array(id_a), pa.array(id_b), pa.array(np.ones(len(id_a), np.int64))], names=names)
    yield pa.record_batch([pa.array([x], pa.int64()) for x in (None, None, other)], names=names)


_FOUND = "id_a long, id_b long, n long"


def _by_block(a: DataFrame, b: DataFrame, plan: SizePlan, block: BlockPlan, rule: Rule | None, p: int, q: int, g: int) -> DataFrame:
    """A record goes to the cells of all blocks of the other side, for each group of tables."""
    words, tables, cell = plan.word_names(), len(block.tables()), _Cell(plan, block, rule)

    def dealt(v: DataFrame, of_b: bool) -> DataFrame:
        own, others = F.pmod(F.xxhash64("id"), F.lit(q if of_b else p)), F.sequence(F.lit(0), F.lit(g * (p if of_b else q) - 1))
        many = v.select("id", *words, own.cast("int").alias("own"), F.explode(others).alias("k"))
        group, other = F.floor(F.col("k") / (p if of_b else q)), F.col("k") % (p if of_b else q)
        number = (group * p + (other if of_b else F.col("own"))) * q + (F.col("own") if of_b else other)
        return many.select(number.cast("int").alias("cell"), F.lit(of_b).alias("b"), "id", *words)

    def run(batches: Iterator[pa.RecordBatch]) -> Iterator[pa.RecordBatch]:
        for number, (of_b, ids, *rows) in _cells(batches):
            x, y = np.flatnonzero(~of_b), np.flatnonzero(of_b)
            if len(x) and len(y):
                yield from _rows(cell.run(range(number // (p * q), tables, g), ids[x], [c[x] for c in rows], ids[y], [c[y] for c in rows]))

    rows = dealt(a, False).unionByName(dealt(b, True)).repartition(max(p * q * g, min(4 * p * q * g, 1000)), "cell").sortWithinPartitions("cell")
    return rows.mapInArrow(run, _FOUND)


def _by_key(a: DataFrame, b: DataFrame, plan: SizePlan, block: BlockPlan, rule: Rule | None, tasks: int, side: int) -> Iterator[DataFrame]:
    """A record goes to its bucket's task, table by table; buckets of many rows are cut into tiles."""
    words, tables, cell = plan.word_names(), block.tables(), _Cell(plan, block, rule)
    key = lambda t: F.xxhash64(*(F.col(v).bitwiseAND(F.lit(m).cast("long")) for v, m in zip(words, t.words, strict=True) if m)).alias("h")
    sizes = None
    for k, t in enumerate(tables):
        for v, of_b in ((a, False), (b, True)):
            own = v.select(F.lit(k).alias("t"), key(t), F.lit(of_b).alias("b"))
            sizes = own if sizes is None else sizes.unionByName(own)
    sizes = sizes.groupBy("t", "h").agg(F.count_if(~F.col("b")).alias("na"), F.count_if("b").alias("nb"))
    sizes = materialize(sizes.filter((F.col("na") > 0) & (F.col("nb") > 0) & (F.greatest("na", "nb") > side)), "sizes", free=True)
    blocks = lambda n: F.coalesce(F.ceil(F.col(n) / side), F.lit(1)).cast("int")
    for k, t in enumerate(tables):
        def run(batches: Iterator[pa.RecordBatch], k: int = k) -> Iterator[pa.RecordBatch]:
            held = [[c.to_numpy(zero_copy_only=False) for c in batch.columns] for batch in batches]
            if held:
                of_b, tile, ids, *rows = [np.concatenate(c) for c in zip(*held, strict=True)]
                held.clear()
                x, y = np.flatnonzero(~of_b), np.flatnonzero(of_b)
                if len(x) and len(y):
                    yield from _rows(cell.run(range(k, k + 1), ids[x], [c[x] for c in rows], ids[y], [c[y] for c in rows], (tile[x], tile[y])))

        rows = a.select(key(t), F.lit(False).alias("b"), "id", *words).unionByName(b.select(key(t), F.lit(True).alias("b"), "id", *words))
        dealt = rows.join(F.broadcast(sizes.filter(F.col("t") == k).drop("t")), "h", "left")
        dealt = dealt.withColumns({"parts": F.when(F.col("b"), blocks("nb")).otherwise(blocks("na")), "others": F.when(F.col("b"), blocks("na")).otherwise(blocks("nb"))})
        dealt = dealt.withColumn("own", F.pmod(F.xxhash64("id"), F.col("parts")).cast("int")).withColumn("other", F.explode(F.sequence(F.lit(0), F.col("others") - 1)))
        tile = F.when(F.col("b"), F.col("other") * F.col("parts") + F.col("own")).otherwise(F.col("own") * F.col("others") + F.col("other"))
        yield dealt.withColumn("tile", tile.cast("long")).repartition(tasks, "h", "tile").select("b", "tile", "id", *words).mapInArrow(run, _FOUND)


def compared(a: DataFrame, b: DataFrame, plan: SizePlan, block: BlockPlan, rule: Rule | None = None, blocks: tuple[int, int, int] | None = None, side: int = SIDE) -> Iterator[DataFrame]:
    """(id_a, id_b, n): each candidate of two sets of written vectors that satisfies the rule, with n = 1, and under null ids how many candidates don't
    (without a rule: all). A candidate counts once, in the first table in which it meets. In one part, or of wide vectors in a part a table
    where the buckets' rows are fewer than what all cells hold."""
    tables, cores = block.tables(), a.sparkSession.sparkContext.defaultParallelism
    n_a, n_b = a.count(), b.count()
    p, q, g = blocks or shares(n_a, n_b, plan.words, len(tables), cores)
    short = plan.words > NARROW and all(sum(m.bit_count() for m in t.words) <= KEY for t in tables)
    if blocks is None and short and len(tables) * (n_a + n_b) <= g * (q * n_a + p * n_b):
        rows = max(1, BLOCK // (8 * (plan.words + 1)))
        yield from _by_key(a, b, plan, block, rule, max(CELLS * cores, math.ceil((n_a + n_b) / rows)), side)
    else:
        yield _by_block(a, b, plan, block, rule, p, q, g)
