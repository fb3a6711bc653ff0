"""Sizes of compact vectors, and the plan that fixes them with the hash functions."""

from __future__ import annotations

import math
import random
from dataclasses import dataclass

from pyspark.sql import DataFrame, SparkSession
from pyspark.sql import functions as F

from linkforge.functions.normalize import FIELDS
from linkforge.functions.qgram import gram_set

#: Fixed value: the prime of the hash family ((a x + b) mod P) mod m.
P = 2**31 - 1
#: Bits in a word: 60, so that no engine meets the sign bit.
WORD = 60


def expected_occupied(b: float, m: int) -> float:
    """Positions expected to be set by b grams in m positions."""
    return m * (1 - (1 - 1 / m) ** b)


def expected_collisions(b: float, m: int) -> float:
    return b - expected_occupied(b, m)


def optimal_size(b: float, rho: float = 1, r: float = 1 / 3) -> int:
    """The size for b grams with rho collisions tolerated, at confidence 1 - r."""
    return math.ceil((b - rho) / (1 - math.exp(-r)) - 1e-9)


def exact_size(b: float, rho: float = 1) -> int:
    """The smallest size at which no more than rho collisions are expected."""
    lo, hi = 1, 2
    while expected_collisions(b, hi) > rho:
        lo, hi = hi, hi * 2
    while lo < hi:
        mid = (lo + hi) // 2
        lo, hi = (lo, mid) if expected_collisions(b, mid) <= rho else (mid + 1, hi)
    return lo


def draw_affine(rng: random.Random) -> tuple[int, int]:
    """One (a, b), both in (0, P), of the pairwise independent family."""
    return rng.randrange(1, P), rng.randrange(1, P)


@dataclass(frozen=True)
class Attribute:
    """A field: mean grams b, size m, sampled bits k of rule-aware keys, first bit, hash pair."""

    name: str
    b: float
    m: int
    k: int
    offset: int
    hash_a: int
    hash_b: int


@dataclass(frozen=True)
class SizePlan:
    attributes: tuple[Attribute, ...]
    q: int = 2
    alphabet: str = "AZ_"
    pad: bool = False

    @property
    def width(self) -> int:
        return sum(a.m for a in self.attributes)

    @property
    def words(self) -> int:
        return -(-self.width // WORD)

    def word_names(self) -> list[str]:
        return [f"v{w}" for w in range(self.words)]

    def mask(self, bits: list[int]) -> tuple[int, ...]:
        """The words in which exactly these bits are set."""
        out = [0] * self.words
        for p in bits:
            out[p // WORD] |= 1 << (p % WORD)
        return tuple(out)

    def attribute_mask(self, i: int) -> tuple[int, ...]:
        a = self.attributes[i]
        return self.mask(list(range(a.offset, a.offset + a.m)))

    def to_frame(self, spark: SparkSession) -> DataFrame:
        rows = [(i, a.b, a.m, a.k, a.offset, a.hash_a, a.hash_b, round(expected_collisions(a.b, a.m), 6)) for i, a in enumerate(self.attributes)]
        return spark.createDataFrame(rows, "attr int, b double, m int, k int, bit_offset int, hash_a long, hash_b long, expected_collisions double")


def make_plan(means: list[float], ks: list[int] = (5, 5, 10, 5), seed: int = 7, rho: float = 1, r: float = 1 / 3, exact: bool = False, names=FIELDS, q: int = 2, alphabet: str = "AZ_", pad: bool = False) -> SizePlan:
    """The plan for fields with these mean gram counts."""
    rng, offset, out = random.Random(seed), 0, []
    for name, b, k in zip(names, means, ks, strict=False):
        m = exact_size(b, rho) if exact else optimal_size(b, rho, r)
        out.append(Attribute(name, b, m, k, offset, *draw_affine(rng)))
        offset += m
    return SizePlan(tuple(out), q, alphabet, pad)


def gram_means(records: DataFrame, fields=FIELDS, q: int = 2, alphabet: str = "AZ_", pad: bool = False) -> DataFrame:
    """(attr, b): the exact mean of distinct grams, one pass with partial aggregation."""
    sizes = records.select(*(F.size(gram_set(f, q, alphabet, pad)).alias(f) for f in fields))
    one = sizes.agg(*(F.round(F.avg(f), 6).alias(f) for f in fields))
    return one.select(F.explode(F.array(*(F.struct(F.lit(i).alias("attr"), F.col(f).alias("b")) for i, f in enumerate(fields)))).alias("x")).select("x.*")


def sampled(records: DataFrame, fraction: float, seed: int = 1) -> DataFrame:
    """A uniform sample by a hash of the id, the same in any engine and at any partitioning."""
    return records.filter((F.col("id") % 1000003 * (7368787 + 2 * seed) + 104729) % 1000003 < int(fraction * 1000003))


def estimate_gram_means(records: DataFrame, fraction: float = 0.01, seed: int = 1, **kw) -> DataFrame:
    """(attr, b): the means from a uniform random sample; a mean of a bounded variable needs few rows."""
    return gram_means(sampled(records, fraction, seed), **kw)


#: Plans of the two profiles: mean distinct grams as measured on the record sets cut from documents.
VOTER = make_plan([5.72, 5.72, 19.87, 5.71], (5, 5, 10, 5))
BIB = make_plan([5.72, 5.74, 57.46, 2.96], (5, 5, 12, 5), alphabet="AZ_09")
PLANS = {"voter": VOTER, "bib": BIB}
