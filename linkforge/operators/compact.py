"""Compact record vectors: hashed gram sets packed into 60-bit words (native functions, no shuffle)."""

from __future__ import annotations

from functools import reduce

import pandas as pd
from pyspark.sql import Column, DataFrame
from pyspark.sql import functions as F
from pyspark.sql import types as T

from linkforge.functions.normalize import ALPHABETS
from linkforge.functions.qgram import gram_set
from linkforge.plans.sizing import WORD, Attribute, P, SizePlan


def affine(col: Column, a: int, b: int, m: int) -> Column:
    """((a x + b) mod P) mod m; a x stays below 2^62 for the alphabets and gram lengths in use."""
    return (col * a + b) % P % m


def positions(attr: Attribute, plan: SizePlan, value: Column | str | None = None) -> Column:
    """The distinct positions of a field's bits in the record vector, ascending."""
    grams = gram_set(attr.name if value is None else value, plan.q, plan.alphabet, plan.pad)
    return F.array_sort(F.array_distinct(F.transform(grams, lambda x: affine(x, attr.hash_a, attr.hash_b, attr.m) + attr.offset)))


#: Grams of an alphabet up to which their words are looked up rather than computed.
LOOKUP = 4096


def gram_numbers(value: Column | str, q: int, alphabet: str, pad: bool = False) -> Column:
    """The numbers of a string's grams in order, repeats included; a gram with a letter that isn't of the alphabet is null."""
    letters = ALPHABETS.get(alphabet, alphabet)
    s = F.coalesce(F.col(value) if isinstance(value, str) else value, F.lit(""))
    if pad:
        s = F.when(F.length(s) > 0, F.concat(F.lit("_"), s, F.lit("_"))).otherwise(s)
    n = F.length(s) - (q - 1)

    def number(i: Column) -> Column:
        total = F.lit(0)
        for k in range(q):
            total = total * len(letters) + F.nullif(F.position(F.substring(s, i + k, F.lit(1)), F.lit(letters)), F.lit(0)) - 1
        return total

    return F.when(n >= 1, F.transform(F.sequence(F.lit(1), F.greatest(n, F.lit(1))), number)).otherwise(F.array().cast("array<int>"))


def literal_longs(values: list[int]) -> Column:
    """One array literal, folded once a plan."""
    return F.from_json(F.lit("[" + ",".join(map(str, values)) + "]"), "array<bigint>")


def looked_up(grams: Column, table: list[int]) -> Column:
    """The words of all grams OR-ed together; table has a word a gram."""
    words = literal_longs(table)
    return F.aggregate(grams, F.lit(0).cast("long"), lambda acc, g: acc.bitwiseOR(F.get(words, g)))


def gram_words(position_of, size: int, first: int, last: int) -> dict[int, list[int]]:
    """word number: a word for each of `size` grams, by the positions that position_of(gram) gives."""
    out = {w: [0] * size for w in range(first // WORD, last // WORD + 1)}
    for g in range(size):
        for p in position_of(g):
            out[p // WORD][g] |= 1 << (p % WORD)
    return out


def _pack(bits: Column, word: int) -> Column:
    own = F.filter(bits, lambda p: (p >= word * WORD) & (p < (word + 1) * WORD))
    return F.aggregate(own, F.lit(0).cast("long"), lambda acc, p: acc.bitwiseOR(F.call_function("shiftleft", F.lit(1).cast("long"), (p - word * WORD).cast("int"))))


def packed(per_field: DataFrame, keep: tuple[str, ...], parts: list[dict[int, Column]], words: int) -> DataFrame:
    """keep and v0..: for each word the fields' parts of it. A word is never null, so that no filter on words is inferred."""
    out = []
    for w in range(words):
        own = [part[w] for part in parts if w in part]
        out.append(F.coalesce(reduce(lambda x, y: x.bitwiseOR(y), own), F.lit(0).cast("long")).alias(f"v{w}"))
    return per_field.select(*keep, *out)


def embed(records: DataFrame, plan: SizePlan, keep: tuple[str, ...] = ("id",)) -> DataFrame:
    """keep and the vector's words v0..; a field that is null or too short has no bit set.

    What a gram adds to a word depends on the gram alone: with a small alphabet it is looked up by the gram's number, and each word
    is one pass over the grams. Otherwise positions are computed and packed.
    """
    size = len(ALPHABETS.get(plan.alphabet, plan.alphabet)) ** plan.q
    if size > LOOKUP:
        per_field = records.select(*keep, *(positions(a, plan).alias(f"_p{i}") for i, a in enumerate(plan.attributes)))
        parts = [{w: _pack(F.col(f"_p{i}"), w) for w in range(a.offset // WORD, (a.offset + a.m - 1) // WORD + 1)} for i, a in enumerate(plan.attributes)]
    else:
        per_field = records.select(*keep, *(gram_numbers(a.name, plan.q, plan.alphabet, plan.pad).alias(f"_p{i}") for i, a in enumerate(plan.attributes)))
        parts = []
        for i, a in enumerate(plan.attributes):
            tables = gram_words(lambda g, a=a: [(a.hash_a * g + a.hash_b) % P % a.m + a.offset], size, a.offset, a.offset + a.m - 1)
            parts.append({w: looked_up(F.filter(f"_p{i}", lambda g: g.isNotNull()), t) for w, t in tables.items()})
    return packed(per_field, keep, parts, plan.words)


def embed_agg(records: DataFrame, plan: SizePlan) -> DataFrame:
    """The same vectors by exploding positions and aggregating with bit_or."""
    rows = None
    for a in plan.attributes:
        part = records.select("id", F.explode_outer(positions(a, plan)).alias("p"))
        rows = part if rows is None else rows.unionByName(part)
    bit = F.call_function("shiftleft", F.lit(1).cast("long"), (F.col("p") % WORD).cast("int"))
    return rows.groupBy("id").agg(*(F.coalesce(F.bit_or(F.when(F.floor(F.col("p") / WORD) == w, bit)), F.lit(0).cast("long")).alias(f"v{w}") for w in range(plan.words)))


def embed_arrow(records: DataFrame, plan: SizePlan) -> DataFrame:
    """The same vectors by an Arrow pandas UDF."""
    letters = ALPHABETS[plan.alphabet]
    base = len(letters)

    @F.pandas_udf(T.ArrayType(T.LongType()))
    def pack(*cols: pd.Series) -> pd.Series:
        def one(values) -> list[int]:
            words = [0] * plan.words
            for a, s in zip(plan.attributes, values, strict=True):
                s = s or ""
                for k in range(len(s) - plan.q + 1):
                    x = 0
                    for c in s[k : k + plan.q]:
                        x = x * base + letters.index(c)
                    p = (a.hash_a * x + a.hash_b) % P % a.m + a.offset
                    words[p // WORD] |= 1 << (p % WORD)
            return words

        return pd.Series([one(v) for v in zip(*cols, strict=True)])

    return records.select("id", pack(*(a.name for a in plan.attributes)).alias("_w")).select("id", *(F.col("_w")[w].alias(f"v{w}") for w in range(plan.words)))
