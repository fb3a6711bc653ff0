"""Bit-sampling blocking: probabilities, table counts, and masks of sampled bits."""

from __future__ import annotations

import math
import random
from dataclasses import dataclass

from pyspark.sql import DataFrame, SparkSession

from linkforge.plans.sizing import SizePlan


def base_prob(theta: float, width: int) -> float:
    """The chance that one sampled bit agrees for a pair at distance theta."""
    return 1 - theta / width


def table_prob(theta: float, width: int, k: int) -> float:
    return base_prob(theta, width) ** k


def table_count(prob: float, delta: float = 0.1) -> int:
    """Tables so that a pair that collides in one with this probability is missed by all with probability delta at most."""
    if prob >= 1:
        return 1
    return max(1, math.ceil(math.log(delta) / math.log1p(-prob) - 1e-9))


def recall(prob: float, tables: int) -> float:
    return 1 - (1 - prob) ** tables


@dataclass(frozen=True)
class Table:
    """One blocking table: the structure it belongs to, its number there, its mask words."""

    s: int
    l: int  # noqa: E741
    words: tuple[int, ...]


def draw_masks(plan: SizePlan, k: int, tables: int, seed: int = 11, with_replacement: bool = True, bits: range | None = None, structure: int = 0) -> list[Table]:
    """`tables` masks of k bits each, drawn from all bits or from the given ones. Later tables don't change earlier ones."""
    rng, bits = random.Random(seed * 1009 + structure), bits or range(plan.width)
    draw = (lambda: [rng.choice(bits) for _ in range(k)]) if with_replacement else (lambda: rng.sample(bits, min(k, len(bits))))
    return [Table(structure, n, plan.mask(draw())) for n in range(tables)]


def mask_frame(spark: SparkSession, masks: list[Table]) -> DataFrame:
    """(s, l, m0..): one row a table; a few hundred rows at most, fixed by the plan, so safe to broadcast."""
    n = len(masks[0].words)
    return spark.createDataFrame([(t.s, t.l, *t.words) for t in masks], "s int, l int, " + ", ".join(f"m{w} long" for w in range(n)))
