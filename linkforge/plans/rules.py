"""Classification rules: a tree of attribute thresholds, as an expression over two records' vectors."""

from __future__ import annotations

import re
from dataclasses import dataclass
from functools import reduce

from pyspark.sql import Column
from pyspark.sql import functions as F

from linkforge.plans.sizing import SizePlan


def distance(plan: SizePlan, mask: tuple[int, ...] | None = None, a: str = "a", b: str = "b") -> Column:
    """Hamming distance of columns a0.. and b0.., of the bits in mask or of all: XOR, AND and popcount inside generated code."""
    total = None
    for w in range(plan.words):
        if mask is not None and not mask[w]:
            continue
        x = F.col(f"{a}{w}").bitwiseXOR(F.col(f"{b}{w}"))
        n = F.bit_count(x if mask is None else x.bitwiseAND(F.lit(mask[w])))
        total = n if total is None else total + n
    return total


class Rule:
    def to_column(self, plan: SizePlan) -> Column:
        raise NotImplementedError

    def __and__(self, other: Rule) -> Rule:
        return And((self, other))

    def __or__(self, other: Rule) -> Rule:
        return Or((self, other))

    def __invert__(self) -> Rule:
        return Not(self)


@dataclass(frozen=True)
class Within(Rule):
    """The distance of attribute `attr` is at most theta."""

    attr: int
    theta: int

    def to_column(self, plan):
        return distance(plan, plan.attribute_mask(self.attr)) <= self.theta


@dataclass(frozen=True)
class RecordWithin(Rule):
    """The distance of the whole records is at most theta."""

    theta: int

    def to_column(self, plan):
        return distance(plan) <= self.theta


@dataclass(frozen=True)
class And(Rule):
    parts: tuple[Rule, ...]

    def to_column(self, plan):
        return reduce(lambda x, y: x & y, (p.to_column(plan) for p in self.parts))


@dataclass(frozen=True)
class Or(Rule):
    parts: tuple[Rule, ...]

    def to_column(self, plan):
        return reduce(lambda x, y: x | y, (p.to_column(plan) for p in self.parts))


@dataclass(frozen=True)
class Not(Rule):
    part: Rule

    def to_column(self, plan):
        return ~self.part.to_column(plan)


def all_within(theta: int, n: int = 4) -> Rule:
    return And(tuple(Within(i, theta) for i in range(n)))


def withins(rule: Rule) -> list[Within]:
    """The attribute thresholds in a rule."""
    if isinstance(rule, Within):
        return [rule]
    if isinstance(rule, Not):
        return withins(rule.part)
    return [w for p in getattr(rule, "parts", ()) for w in withins(p)]


def only(rule: And, attrs: list[int]) -> Rule:
    """An AND rule's thresholds on these attributes."""
    kept = tuple(w for w in withins(rule) if w.attr in attrs)
    if not isinstance(rule, And) or not kept:
        raise ValueError("missing values can be ignored in an AND of thresholds, one of which is on a field that is never missing")
    return And(kept) if len(kept) > 1 else kept[0]


def missing(plan: SizePlan, attr: int, letter: str) -> Column:
    """The attribute has no bit set: it was null or too short."""
    words = [F.col(f"{letter}{w}").bitwiseAND(F.lit(m)) for w, m in enumerate(plan.attribute_mask(attr)) if m]
    return reduce(lambda x, y: x & y, (w == 0 for w in words))


def ignoring_missing(rule: Rule, plan: SizePlan) -> Column:
    """The rule with each attribute's threshold taken as met where the attribute is missing on either side."""
    if isinstance(rule, Within):
        return rule.to_column(plan) | missing(plan, rule.attr, "a") | missing(plan, rule.attr, "b")
    if isinstance(rule, Not):
        return ~ignoring_missing(rule.part, plan)
    if isinstance(rule, (And, Or)):
        return reduce(lambda x, y: x & y if isinstance(rule, And) else x | y, (ignoring_missing(p, plan) for p in rule.parts))
    return rule.to_column(plan)


def grade(value: Column, lo: int, hi: int) -> Column:
    """match, possible or non-match by two thresholds."""
    return F.when(value <= lo, "match").when(value <= hi, "possible").otherwise("non-match")


def parse(text: str) -> Rule:
    """A rule from text such as 'f0<=4 AND NOT (f1<=4 OR record<=8)'."""
    tokens = re.findall(r"\(|\)|AND\b|OR\b|NOT\b|f\d+\s*<=\s*\d+|record\s*<=\s*\d+", text, re.I)
    at = 0

    def take() -> str:
        nonlocal at
        at += 1
        return tokens[at - 1]

    def unit() -> Rule:
        t = take()
        if t == "(":
            inner = either()
            take()
            return inner
        if t.upper() == "NOT":
            return Not(unit())
        name, theta = re.split(r"\s*<=\s*", t)
        return RecordWithin(int(theta)) if name.lower() == "record" else Within(int(name[1:]), int(theta))

    def both() -> Rule:
        parts = [unit()]
        while at < len(tokens) and tokens[at].upper() == "AND":
            take()
            parts.append(unit())
        return parts[0] if len(parts) == 1 else And(tuple(parts))

    def either() -> Rule:
        parts = [both()]
        while at < len(tokens) and tokens[at].upper() == "OR":
            take()
            parts.append(both())
        return parts[0] if len(parts) == 1 else Or(tuple(parts))

    return either()


#: The rules of the experiments.
E1 = And((Within(0, 4), Within(1, 4), Within(2, 8)))
E2 = Or((And((Within(0, 4), Within(1, 4))), Within(2, 8)))
E3 = And((Within(0, 4), Not(Within(1, 4))))
DNF = Or((And((Within(0, 4), Within(1, 4))), And((Within(2, 8), Within(3, 4)))))
CNF = And((Or((Within(0, 4), Within(1, 4))), Or((Within(2, 8), Within(3, 4)))))
