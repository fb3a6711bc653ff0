"""Per-field Bloom filters with record-level bit sampling: the grams of a field set 15 of its 500 bits each."""

from __future__ import annotations

import hashlib
from collections.abc import Iterator
from functools import cache

import numpy as np
import pyarrow as pa
import pyarrow.compute as pc
from pyspark.sql import Column, DataFrame
from pyspark.sql import functions as F
from pyspark.sql import types as T

from linkforge.functions.normalize import ALPHABETS, FIELDS
from linkforge.operators.compact import gram_words
from linkforge.plans.rulelsh import BlockPlan
from linkforge.plans.bitlsh import draw_masks
from linkforge.plans.rules import And, Rule, Within
from linkforge.plans.sizing import WORD, Attribute, SizePlan

#: Filter bits a field, hash functions, sampled bits, table counts of the two schemes.
BITS, HASHES, K, TABLES = 500, 15, 30, {"PL": 4, "PH": 43}
PLAN = SizePlan(tuple(Attribute(f, 0.0, BITS, K, i * BITS, 1, 1) for i, f in enumerate(FIELDS)))
RULES: dict[str, Rule] = {"PL": And(tuple(Within(i, 45) for i in range(4))), "PH": And((Within(0, 45), Within(1, 45), Within(2, 90)))}


def filter_positions(value: Column, bits: int = BITS, hashes: int = HASHES, q: int = 2) -> Column:
    """The distinct positions a string's grams set: double hashing of the gram's MD5 and SHA-1."""
    s = F.coalesce(value, F.lit(""))
    n = F.length(s) - (q - 1)
    number = lambda h: F.conv(F.substring(h, 1, 15), 16, 10).cast("long") % bits
    grams = F.array_distinct(F.transform(F.sequence(F.lit(1), F.greatest(n, F.lit(1))), lambda i: F.substring(s, i, F.lit(q))))
    hashed = F.transform(grams, lambda g: F.struct(number(F.md5(g.cast("binary"))).alias("x"), number(F.sha1(g.cast("binary"))).alias("y")))
    each = F.flatten(F.transform(hashed, lambda h: F.transform(F.sequence(F.lit(0), F.lit(hashes - 1)), lambda i: (h["x"] + i * h["y"]) % bits)))
    return F.when(n >= 1, F.array_distinct(each)).otherwise(F.array().cast("array<bigint>"))


def gram_positions(gram: str, bits: int = BITS, hashes: int = HASHES) -> list[int]:
    """The positions of one gram."""
    x, y = (int(h(gram.encode()).hexdigest()[:15], 16) % bits for h in (hashlib.md5, hashlib.sha1))
    return [(x + i * y) % bits for i in range(hashes)]


#: Records whose grams are looked up at once.
AT_ONCE = 2_048


@cache
def _gram_words(offset: int, bits: int, alphabet: str = "AZ_09") -> tuple[int, np.ndarray]:
    """(first word, the words of each gram of the alphabet, by its number)."""
    letters = ALPHABETS[alphabet]
    tables = gram_words(lambda g: [p + offset for p in gram_positions(letters[g // len(letters)] + letters[g % len(letters)], bits)], len(letters) ** 2, offset, offset + bits - 1)
    return min(tables), np.array([tables[w] for w in sorted(tables)], np.int64).T.copy()


def _letters(alphabet: str = "AZ_09") -> np.ndarray:
    """The number of each byte in the alphabet, -1 if it isn't of it."""
    out = np.full(256, -1, np.int16)
    out[np.frombuffer(ALPHABETS[alphabet].encode(), np.uint8)] = np.arange(len(ALPHABETS[alphabet]))
    return out


def _add(out: np.ndarray, values: pa.Array, a: Attribute) -> None:
    """Adds a field's filters to the words of its records: grams are looked up, those with another letter hashed."""
    first, words = _gram_words(a.offset, a.m)
    values = pc.fill_null(values.cast(pa.large_string()), "")
    starts = np.frombuffer(values.buffers()[1], np.int64)[values.offset : values.offset + len(values) + 1]
    text = np.frombuffer(values.buffers()[2] or b"", np.uint8)[starts[0] : starts[-1]]
    starts = starts - starts[0]
    number = _letters()[text]
    odd = np.flatnonzero(np.diff(np.concatenate(([0], np.cumsum(number < 0)))[starts]))
    grams = np.zeros(len(number), np.int64)
    grams[:-1] = number[:-1].astype(np.int64) * len(ALPHABETS["AZ_09"]) + number[1:]
    has = np.diff(starts) >= 2
    has[odd] = False
    rows = np.flatnonzero(has)
    n = starts[rows + 1] - starts[rows] - 1
    at = np.arange(n.sum()) + np.repeat(starts[rows] - np.cumsum(n) + n, n)
    if len(rows):
        out[rows, first : first + words.shape[1]] |= np.bitwise_or.reduceat(words[grams[at]], np.cumsum(n) - n, axis=0)
    for row in odd:
        s = values[int(row)].as_py()
        for p in {p + a.offset for i in range(len(s) - 1) for p in gram_positions(s[i : i + 2], a.m)}:
            out[row, p // WORD] |= 1 << p % WORD


def embed(records: DataFrame, plan: SizePlan = PLAN) -> DataFrame:
    """(id, v0..): the fields' filters end to end, in 60-bit words.

    The words a gram adds are looked up by its number, those of all grams of some records together. A field with a letter that the tables
    don't have is hashed gram by gram.
    """
    fields, names = [a.name for a in plan.attributes], ["id", *plan.word_names()]

    def run(batches: Iterator[pa.RecordBatch]) -> Iterator[pa.RecordBatch]:
        for batch in batches:
            for lo in range(0, batch.num_rows, AT_ONCE):
                part = batch.slice(lo, AT_ONCE)
                out = np.zeros((part.num_rows, plan.words), np.int64)
                for a, values in zip(plan.attributes, part.columns[1:], strict=True):
                    _add(out, values, a)
                yield pa.record_batch([part.columns[0], *(pa.array(np.ascontiguousarray(c)) for c in out.T)], names=names)

    given = records.select("id", *(F.col(f).cast("string") for f in fields))
    return given.mapInArrow(run, T.StructType([given.schema["id"], *(T.StructField(w, T.LongType()) for w in names[1:])]))


def block_plan(scheme: str = "PL", tables: int | None = None, seed: int = 31) -> BlockPlan:
    return BlockPlan((tuple(draw_masks(PLAN, K, tables or TABLES[scheme], seed)),))
