"""Blocking joins and linkage.

The index is a relation (s, l, key words, id, vector words): a record's row in every blocking table. Candidates
come from one equi-join on the key; a pair that meets in several tables is kept in the first only, which is a
filter on the vectors at hand, so no pair is shuffled.
"""

from __future__ import annotations

from collections.abc import Callable, Iterator
from functools import reduce

from pyspark.sql import Column, DataFrame
from pyspark.sql import functions as F

from linkforge.operators.compact import embed
from linkforge.operators.components import connected_components
from linkforge.plans.bitlsh import Table, mask_frame
from linkforge.plans.rulelsh import BlockPlan
from linkforge.plans.rulelsh import compile as compile_rule
from linkforge.plans.rules import Rule, distance, ignoring_missing, only, withins
from linkforge.plans.sizing import SizePlan
from linkforge.session import materialize


#: The most index rows (of 24 to 100 bytes) that strategy="broadcast" takes.
BROADCAST_ROWS = 2_000_000
#: The most mask words that a test on a pair writes out, which Spark compiles; over more it is a fold over a literal, which Spark interprets.
WRITTEN_OUT = 24
#: The most words of vectors whose rows are joined on a hash of their key.
NARROW = 8


def _words(df: DataFrame, letter: str = "v") -> list[str]:
    return [c for c in df.columns if c.startswith(letter) and c[len(letter) :].isdigit()]


def block_keys(vectors: DataFrame, masks: list[Table]) -> DataFrame:
    """(s, l, k0.., id, v0..): the key of a record in each table. The masks are broadcast; their number is the plan's."""
    n = len(masks[0].words)
    joined = vectors.join(F.broadcast(mask_frame(vectors.sparkSession, masks)))
    return joined.select("s", "l", *(F.col(f"v{w}").bitwiseAND(F.col(f"m{w}")).alias(f"k{w}") for w in range(n)), *[c for c in vectors.columns])


def build_index(vectors: DataFrame, masks: list[Table]) -> DataFrame:
    keys = block_keys(vectors, masks)
    return keys.repartition("s", "l", *[c for c in keys.columns if c[0] == "k" and c[1:].isdigit()])


def save_index(index: DataFrame, name: str, buckets: int = 16, path: str | None = None) -> None:
    """A bucketed, sorted table, in a folder that all executors share: later probes shuffle their own side only."""
    keys = ["s", "l", *[c for c in index.columns if c[0] == "k" and c[1:].isdigit()]]
    index.write.mode("overwrite").bucketBy(buckets, *keys).sortBy(*keys).saveAsTable(name, path=path)


def _mask_array(masks: list[Table]) -> Column:
    """All masks as one literal array column, so that a test over them is one expression of bounded size."""
    return F.from_json(F.lit("[" + ",".join("{" + f'"i":{i},"s":{t.s},"l":{t.l},' + ",".join(f'"m{w}":{m}' for w, m in enumerate(t.words)) + "}" for i, t in enumerate(masks)) + "]"), "array<struct<i:int,s:int,l:int," + ",".join(f"m{w}:bigint" for w in range(len(masks[0].words))) + ">>")


def _exists(masks: list[Table], test: Callable[[Column | dict[str, Column]], Column]) -> Column:
    """Whether some table passes the test."""
    if len(masks) * len(masks[0].words) > WRITTEN_OUT:
        return F.exists(_mask_array(masks), test)
    literal = lambda i, t: {"i": F.lit(i), "s": F.lit(t.s), "l": F.lit(t.l)} | {f"m{w}": F.lit(m).cast("long") for w, m in enumerate(t.words)}
    return reduce(lambda x, y: x | y, (test(literal(i, t)) for i, t in enumerate(masks)))


def _meets(t: Column | dict[str, Column], n: int, a: str = "a", b: str = "b") -> Column:
    """The pair has the same key in table t."""
    same = F.lit(True)
    for w in range(n):
        same &= F.col(f"{a}{w}").bitwiseXOR(F.col(f"{b}{w}")).bitwiseAND(t[f"m{w}"]) == 0
    return same


def first_table(masks: list[Table]) -> Column:
    """The pair's row is of the first table in which the two meet."""
    n = len(masks[0].words)
    earlier = lambda t: (t["s"] < F.col("s")) | ((t["s"] == F.col("s")) & (t["l"] < F.col("l")))
    return ~_exists(masks, lambda t: earlier(t) & _meets(t, n))


def meets_any(structures: tuple[tuple[Table, ...], ...]) -> Column:
    tables = [t for g in structures for t in g]
    n = len(tables[0].words)
    return _exists(tables, lambda t: _meets(t, n))


def _indexed(vectors: DataFrame, masks: list[Table], letter: str, before: int = 0) -> DataFrame:
    """(h, t, id_x, x0..): a record's row in each table, its key as a hash of the table's number and the key words, which aren't kept.
    Tables are numbered from `before`."""
    words = _words(vectors)
    numbered = vectors.sparkSession.createDataFrame([(before + k, *t.words) for k, t in enumerate(masks)], "t int, " + ", ".join(f"m{w} long" for w in range(len(words))))
    keys = [F.col(v).bitwiseAND(F.col(f"m{w}")) for w, v in enumerate(words)]
    return vectors.select("id", *words).join(F.broadcast(numbered)).select(F.xxhash64("t", *keys).alias("h"), "t", F.col("id").alias(f"id_{letter}"), *(F.col(v).alias(f"{letter}{w}") for w, v in enumerate(words)))


def _salted(left: DataFrame, right: DataFrame, salt: int) -> tuple[DataFrame, DataFrame]:
    if salt == 1:
        return left, right
    return left.withColumn("salt", F.pmod(F.xxhash64("id_a"), F.lit(salt))), right.withColumn("salt", F.explode(F.sequence(F.lit(0).cast("long"), F.lit(salt - 1).cast("long"))))


def _own_table(masks: list[Table], before: int) -> dict[str, Column]:
    """The table of a row's number t."""
    n = len(masks[0].words)
    if len(masks) * n > WRITTEN_OUT:
        t = F.get(_mask_array(masks), F.col("t") - before)
        return {k: t[k] for k in ("s", "l", *(f"m{w}" for w in range(n)))}
    chosen = lambda of: reduce(lambda x, k: F.when(F.col("t") == before + k, of(masks[k])).otherwise(x), range(1, len(masks)), of(masks[0]))
    return {"s": chosen(lambda t: F.lit(t.s)), "l": chosen(lambda t: F.lit(t.l))} | {f"m{w}": chosen(lambda t, w=w: F.lit(t.words[w]).cast("long")) for w in range(n)}


def _met(a: DataFrame, b: DataFrame, masks: list[Table], strategy: str, salt: int, before: int = 0) -> DataFrame:
    """(t, id_a, id_b, a0.., b0..): raw_pairs() of narrow vectors by the table's number."""
    left, right = _salted(_indexed(a, masks, "a", before), _indexed(b, masks, "b", before).withColumnRenamed("t", "u"), salt)
    met = right.join(left.hint(strategy) if strategy != "auto" else left, ["h"] if salt == 1 else ["h", "salt"])
    n = len(masks[0].words)
    met = met.filter((F.col("t").bitwiseXOR(F.col("u")) == 0) & _meets(_own_table(masks, before), n))
    return met.select("t", "id_a", "id_b", *(f"a{w}" for w in range(n)), *(f"b{w}" for w in range(n)))


def _first_met(a: DataFrame, b: DataFrame, masks: list[Table], part: slice = slice(None), strategy: str = "auto", salt: int = 1) -> DataFrame:
    """(id_a, id_b, a0.., b0..): pairs that meet in the tables of a part and in no table before."""
    some, n = masks[part], len(masks[0].words)
    if n > NARROW:
        return raw_pairs(a, b, some, strategy, salt).filter(first_table(masks)).drop("s", "l")
    _bounded(a, some, strategy)
    before = part.start or 0
    return _met(a, b, some, strategy, salt, before).filter(~_exists(masks[: before + len(some)], lambda t: (t["i"] < F.col("t")) & _meets(t, n))).drop("t")


def _bounded(a: DataFrame, masks: list[Table], strategy: str) -> None:
    if strategy == "broadcast" and (rows := a.count() * len(masks)) > BROADCAST_ROWS:
        raise ValueError(f"{rows} index rows are too many to broadcast: take another strategy")


def raw_pairs(a: DataFrame, b: DataFrame, masks: list[Table], strategy: str = "auto", salt: int = 1) -> DataFrame:
    """(s, l, id_a, id_b, a0.., b0..): a row for each table in which two records meet.

    Rows are joined on a hash of their key, and whether the keys are equal is then seen on the vectors, so that no key travels.
    strategy: auto, shuffle_hash, merge or broadcast. broadcast sends A's rows of all tables to every executor; candidates() takes A in
    parts of BROADCAST_ROWS of them. salt > 1 spreads
    each key of A over that many and repeats B's rows as often, for keys hotter than skew splitting can level.
    """
    n = len(masks[0].words)
    _bounded(a, masks, strategy)
    if n > NARROW:  # wide vectors, as of Bloom filters: the key words are joined as they are
        keys = [f"k{w}" for w in range(n)]
        side = lambda df, x: block_keys(df.select("id", *_words(df)), masks).select("s", "l", *keys, F.col("id").alias(f"id_{x}"), *(F.col(f"v{w}").alias(f"{x}{w}") for w in range(n)))
        left, right = _salted(side(a, "a"), side(b, "b"), salt)
        return right.join(left.hint(strategy) if strategy != "auto" else left, ["s", "l", *keys, *(["salt"] if salt > 1 else [])]).drop("salt", *keys)
    t = _own_table(masks, 0)
    return _met(a, b, masks, strategy, salt).select(t["s"].alias("s"), t["l"].alias("l"), "id_a", "id_b", *(f"a{w}" for w in range(n)), *(f"b{w}" for w in range(n)))


def _as_asked(pairs: DataFrame, plan: BlockPlan) -> DataFrame:
    """Pairs that meet in the plan's other structures as it asks."""
    for group in plan.required:
        pairs = pairs.filter(meets_any(group))
    for structure in plan.forbidden:
        pairs = pairs.filter(~meets_any((structure,)))
    return pairs


def candidates(a: DataFrame, b: DataFrame, plan: BlockPlan, dedup: str = "first_table", strategy: str = "auto", salt: int = 1) -> DataFrame:
    """(id_a, id_b, a0.., b0..): each pair once that shares a bucket as the block plan asks.

    dedup: first_table keeps a pair's row of the first table, by its vectors. distinct and iterative compare rows, by dropDuplicates or by
    anti-joins table by table; only the rows of pairs that meet in several tables are shuffled for that, all others are single.
    """
    masks = plan.tables()
    if strategy == "broadcast" and (n := a.count()) > 1 and n * len(masks) > BROADCAST_ROWS:  # A in parts, each broadcast and written in its turn
        out, parts = None, -(-5 * n * len(masks) // (4 * BROADCAST_ROWS))
        for k in range(parts):
            part = a.filter(F.pmod(F.xxhash64("id", F.lit(n)), F.lit(parts)) == k)
            one = materialize(candidates(part, b, plan, dedup, strategy, salt), "part", free=True)
            out = one if out is None else out.unionByName(one)
        return out
    if dedup == "first_table":
        return _as_asked(_first_met(a, b, masks, strategy=strategy, salt=salt), plan)
    once = raw_pairs(a, b, masks, strategy, salt).drop("s", "l").filter(~_repeated(masks)) if len(masks) > 1 else None
    if dedup == "distinct":
        several = raw_pairs(a, b, masks, strategy, salt).drop("s", "l").filter(_repeated(masks)).dropDuplicates(["id_a", "id_b"]) if len(masks) > 1 else raw_pairs(a, b, masks, strategy, salt).drop("s", "l")
        return _as_asked(several if once is None else once.unionByName(several), plan)
    found = once
    seen = None
    for t in masks:
        now = raw_pairs(a, b, [t], strategy, salt).drop("s", "l")
        if once is not None:
            now = now.filter(_repeated(masks))
        if seen is not None:
            now = now.join(seen.select("id_a", "id_b"), ["id_a", "id_b"], "left_anti").select(*seen.columns)
        now = materialize(now, "table", free=True)
        seen = now if seen is None else seen.unionByName(now)
        found = now if found is None else found.unionByName(now)
    return _as_asked(found, plan)


def is_candidate(plan: BlockPlan) -> Column:
    """Whether the two vectors at hand make a candidate pair of the plan."""
    out = meets_any(plan.generators)
    for group in plan.required:
        out &= meets_any(group)
    for structure in plan.forbidden:
        out &= ~meets_any((structure,))
    return out


def _repeated(masks: list[Table]) -> Column:
    """The pair meets in several tables."""
    n = len(masks[0].words)
    return F.size(F.filter(_mask_array(masks), lambda t: _meets(t, n))) > 1


def classify(pairs: DataFrame, plan: SizePlan, rule: Rule) -> DataFrame:
    """(id_a, id_b, d0.., matched)."""
    distances = [distance(plan, plan.attribute_mask(i)).cast("int").alias(f"d{i}") for i in range(len(plan.attributes))]
    return pairs.select("id_a", "id_b", *distances, rule.to_column(plan).alias("matched"))


def link(a: DataFrame, b: DataFrame, plan: SizePlan, block: BlockPlan, rule: Rule, **how) -> DataFrame:
    """Matched pairs of two record sets."""
    return classify(candidates(embed(a, plan), embed(b, plan), block, **how), plan, rule).filter("matched")


def link_with_missing(a: DataFrame, b: DataFrame, plan: SizePlan, rule: Rule, policy: str = "zero") -> DataFrame:
    """Matched pairs of record sets with missing values, (id_a, id_b, d0.., matched).

    policy: zero compares a missing field as one without any gram; exclude leaves out records that miss a field of the rule;
    wildcard takes a threshold as met where the field is missing on either side (blocking is then by the fields that nobody misses).
    """
    attrs = sorted({w.attr for w in withins(rule)})
    va, vb = embed(a, plan), embed(b, plan)
    lacks = lambda i: reduce(lambda x, y: x & y, (F.col(f"v{w}").bitwiseAND(F.lit(m)) == 0 for w, m in enumerate(plan.attribute_mask(i)) if m))
    if policy == "exclude":
        whole = reduce(lambda x, y: x & y, (~lacks(i) for i in attrs))
        va, vb = va.filter(whole), vb.filter(whole)
    if policy != "wildcard":
        return classify(candidates(va, vb, compile_rule(rule, plan)), plan, rule).filter("matched")
    counts = va.unionByName(vb).agg(*(F.count_if(lacks(i)).alias(f"m{i}") for i in attrs)).first()
    there = [i for i in attrs if not counts[f"m{i}"]]
    block = compile_rule(only(rule, there), plan)
    pairs = candidates(va, vb, block).filter(ignoring_missing(rule, plan))
    return classify(pairs, plan, rule)


def waves(a: DataFrame, b: DataFrame, plan: BlockPlan, tables_a_wave: int = 16) -> Iterator[DataFrame]:
    """candidates() a few tables at a time: a pair is in the wave of the first table in which it meets."""
    masks = plan.tables()
    for k in range(0, len(masks), tables_a_wave):
        yield _as_asked(_first_met(a, b, masks, slice(k, k + tables_a_wave)), plan)


def link_waves(a: DataFrame, b: DataFrame, plan: SizePlan, block: BlockPlan, rule: Rule, tables_a_wave: int = 16) -> DataFrame:
    """link() with the tables taken a few at a time, each wave written before the next: disk for one wave's rows is enough.

    Waves are independent: whether a pair belongs to an earlier table is decided on its vectors.
    """
    va, vb, out = materialize(embed(a, plan), "vectors"), materialize(embed(b, plan), "vectors"), None
    for pairs in waves(va, vb, block, tables_a_wave):
        wave = materialize(classify(pairs, plan, rule).filter("matched"), "wave", free=True)
        out = wave if out is None else out.unionByName(wave)
    return out


def link_many(records: DataFrame, plan: SizePlan, block: BlockPlan, rule: Rule) -> DataFrame:
    """(src_a, src_b, id_a, id_b, d0.., matched) over a union of record sets with a column src: pairs of different sets, each once."""
    v = materialize(embed(records, plan, keep=("id", "src")), "vectors")
    masks, n = block.tables(), plan.words
    keys = block_keys(v, masks)
    on = ["s", "l", *(f"k{w}" for w in range(n))]
    left = keys.select(*on, F.col("id").alias("id_a"), F.col("src").alias("src_a"), *(F.col(f"v{w}").alias(f"a{w}") for w in range(n)))
    right = keys.select(*on, F.col("id").alias("id_b"), F.col("src").alias("src_b"), *(F.col(f"v{w}").alias(f"b{w}") for w in range(n)))
    pairs = left.join(right, on).filter((F.col("src_a") < F.col("src_b"))).filter(first_table(masks))
    distances = [distance(plan, plan.attribute_mask(i)).cast("int").alias(f"d{i}") for i in range(len(plan.attributes))]
    return pairs.select("src_a", "src_b", "id_a", "id_b", *distances, rule.to_column(plan).alias("matched")).filter("matched")


def dedupe_pairs(records: DataFrame, plan: SizePlan, block: BlockPlan, rule: Rule) -> DataFrame:
    """Matched pairs within one set, the smaller id first."""
    v = embed(records, plan)
    return classify(candidates(v, v, block).filter("id_a < id_b"), plan, rule).filter("matched")


def dedupe(records: DataFrame, plan: SizePlan, block: BlockPlan, rule: Rule) -> DataFrame:
    """(id, cluster): the smallest id that matches reach, for every record."""
    found = connected_components(dedupe_pairs(records, plan, block, rule), "id_a", "id_b")
    return records.select("id").join(found.withColumnRenamed("node", "id"), "id", "left").select("id", F.coalesce("component", "id").alias("cluster"))


def total_distance(pairs: DataFrame) -> Column:
    d = [F.col(c) for c in pairs.columns if c[0] == "d" and c[1:].isdigit()]
    return sum(d[1:], d[0])


def best_match(pairs: DataFrame) -> DataFrame:
    """(id_b, id_a, dist): the nearest A record of each B record, ties by id; an aggregation with map-side combine."""
    best = pairs.groupBy("id_b").agg(F.min(F.struct(total_distance(pairs).alias("dist"), "id_a")).alias("best"))
    return best.select("id_b", "best.id_a", "best.dist")


def one_to_one(pairs: DataFrame, tie: str = "hash") -> DataFrame:
    """Greedy assignment: mutual best pairs are taken and their records removed, until none is left.

    Ties are broken by a hash of the pair, the same for both sides, so that a round takes many pairs of an equally near group; with
    tie="id" by the smallest ids, which any engine can repeat but takes one pair of such a group a round.
    """
    keys = F.xxhash64("id_a", "id_b") if tie == "hash" else F.lit(0).cast("long")
    rank = F.struct("dist", keys.alias("tie"), "id_a", "id_b")
    left = materialize(pairs.select("id_a", "id_b", total_distance(pairs).alias("dist")).filter("id_a is not null and id_b is not null"), "assign")
    out = None
    while out is None or not left.isEmpty():
        by_a = left.groupBy("id_a").agg(F.min(rank).alias("x")).select("id_a", F.col("x.id_b").alias("id_b"))
        by_b = left.groupBy("id_b").agg(F.min(rank).alias("x")).select(F.col("x.id_a").alias("id_a"), "id_b")
        taken = materialize(left.join(by_a, ["id_a", "id_b"], "left_semi").join(by_b, ["id_a", "id_b"], "left_semi"), "assign")
        out = taken if out is None else out.unionByName(taken)
        left = materialize(left.join(taken.select("id_a"), "id_a", "left_anti").join(taken.select("id_b"), "id_b", "left_anti").select("id_a", "id_b", "dist"), "assign")
    return out


def salted_counts(rows: DataFrame, keys: list[str], salt: int = 32) -> DataFrame:
    """(keys, n): sizes of groups, hot ones counted in `salt` parts that are then put together."""
    parts = rows.withColumn("_salt", F.pmod(F.monotonically_increasing_id(), F.lit(salt))).groupBy(*keys, "_salt").agg(F.count(F.lit(1)).alias("n"))
    return parts.groupBy(*keys).agg(F.sum("n").alias("n"))


def attach_fields(pairs: DataFrame, a: DataFrame, b: DataFrame, fields) -> DataFrame:
    """Final matches with both records' fields, joined late so that wide columns are shuffled for matches only."""
    left = a.select(F.col("id").alias("id_a"), *(F.col(f).alias(f"{f}_a") for f in fields))
    right = b.select(F.col("id").alias("id_b"), *(F.col(f).alias(f"{f}_b") for f in fields))
    return pairs.join(left, "id_a").join(right, "id_b")


def report(pairs: DataFrame, truth: DataFrame) -> DataFrame:
    """(outcome, n): pairs found and true, found only, true only, by a full outer join."""
    found, true = pairs.select("id_a", "id_b", F.lit(1).alias("f")), truth.select("id_a", "id_b", F.lit(1).alias("t"))
    return found.join(true, ["id_a", "id_b"], "full_outer").groupBy(F.when(F.col("f").isNull(), "missed").when(F.col("t").isNull(), "extra").otherwise("found").alias("outcome")).agg(F.count(F.lit(1)).alias("n"))
