"""Rule-aware blocking: a rule becomes blocking structures, some joined (generators), some tested on the joined pair.

Since the vectors ride along with the keys, whether a pair shares a bucket of any structure is a function of
the two vectors and the masks. So only one positive part of an AND has to be shuffled; the other parts, and NOT,
are filters on the pair.
"""

from __future__ import annotations

import math
from dataclasses import dataclass

from linkforge.plans.bitlsh import Table, draw_masks, table_count
from linkforge.plans.rules import And, Not, Or, RecordWithin, Rule, Within
from linkforge.plans.sizing import SizePlan


def within_prob(w: Within, plan: SizePlan) -> float:
    a = plan.attributes[w.attr]
    return (1 - w.theta / a.m) ** a.k


def and_prob(probs: list[float]) -> float:
    return math.prod(probs)


def or_prob(probs: list[float]) -> float:
    """By inclusion and exclusion under independence."""
    return 1 - math.prod(1 - p for p in probs)


def not_prob(prob: float) -> float:
    return 1 - prob


def prob(rule: Rule, plan: SizePlan) -> float:
    """The chance that a pair which just satisfies the rule shares the bucket of one table group."""
    if isinstance(rule, Within):
        return within_prob(rule, plan)
    if isinstance(rule, And):
        return and_prob([prob(p, plan) for p in rule.parts])
    if isinstance(rule, Or):
        return or_prob([prob(p, plan) for p in rule.parts])
    if isinstance(rule, Not):
        return not_prob(prob(rule.part, plan))
    raise TypeError(rule)


def tables_for(rule: Rule, plan: SizePlan, delta: float = 0.1) -> int:
    return table_count(prob(rule, plan), delta)


@dataclass(frozen=True)
class BlockPlan:
    """generators: structures whose buckets make the pairs; required: groups of structures, of each of which one must
    share a bucket; forbidden: structures that must share none."""

    generators: tuple[tuple[Table, ...], ...]
    required: tuple[tuple[tuple[Table, ...], ...], ...] = ()
    forbidden: tuple[tuple[Table, ...], ...] = ()

    def tables(self) -> list[Table]:
        return [t for g in self.generators for t in g]


def _flat_and(rule: Rule) -> list[Rule]:
    return [x for p in rule.parts for x in _flat_and(p)] if isinstance(rule, And) else [rule]


def push_not(rule: Rule) -> Rule:
    """The same rule with NOT at thresholds only."""
    if isinstance(rule, Not):
        x = rule.part
        if isinstance(x, Not):
            return push_not(x.part)
        if isinstance(x, (And, Or)):
            return (Or if isinstance(x, And) else And)(tuple(push_not(Not(p)) for p in x.parts))
        return rule
    if isinstance(rule, (And, Or)):
        return type(rule)(tuple(push_not(p) for p in rule.parts))
    return rule


def blocks(rule: Rule) -> bool:
    """Whether pairs that satisfy a rule (NOT at thresholds only) must be near in some way, so that keys can find them."""
    if isinstance(rule, Not):
        return False
    if isinstance(rule, And):
        return any(blocks(p) for p in rule.parts)
    if isinstance(rule, Or):
        return all(blocks(p) for p in rule.parts)
    return True


def compile(rule: Rule, plan: SizePlan, delta: float = 0.1, seed: int = 23, or_tables: str = "independent", not_mode: str = "verify", record_k: int = 30, allow_all_pairs: bool = False) -> BlockPlan:
    """The structures of a rule. or_tables: 'joint' uses one table count from the OR's probability, 'independent' one a branch.
    not_mode: 'blocking' drops pairs that share a bucket of the negated attribute, 'verify' leaves NOT to the exact rule."""
    counter = iter(range(1000))

    def structure(parts: list[Within], tables: int | None = None) -> tuple[Table, ...]:
        s = next(counter)
        n = tables or table_count(and_prob([within_prob(w, plan) for w in parts]), delta)
        drawn = []
        for w in parts:
            a = plan.attributes[w.attr]
            drawn.append(draw_masks(plan, a.k, n, seed + w.attr * 31, bits=range(a.offset, a.offset + a.m), structure=s))
        return tuple(Table(s, k, tuple(_or_words([d[k].words for d in drawn]))) for k in range(n))

    def positive(r: Rule, tables: int | None = None) -> list[tuple[Table, ...]]:
        """Structures of which one at least shares a bucket."""
        if isinstance(r, Within):
            return [structure([r], tables)]
        if isinstance(r, And) and all(isinstance(p, Within) for p in _flat_and(r)):
            return [structure(_flat_and(r), tables)]
        if isinstance(r, Or):
            joint = tables_for(r, plan, delta) if or_tables == "joint" else tables
            return [g for p in r.parts for g in positive(p, joint)]
        if isinstance(r, RecordWithin):
            s = next(counter)
            return [tuple(draw_masks(plan, record_k, table_count((1 - r.theta / plan.width) ** record_k, delta), seed, structure=s))]
        if isinstance(r, And):  # what satisfies all parts satisfies the one that makes the fewest pairs
            flat = _flat_and(r)
            withins = [p for p in flat if isinstance(p, Within)]
            options = ([[structure(withins, tables)]] if withins else []) + [positive(p, tables) for p in flat if isinstance(p, (Or, RecordWithin)) and blocks(p)]
            if options:
                return min(options, key=chance)
        raise ValueError(f"no blocking for {r}")

    # the group with the fewest expected pairs makes them: fewer bits agree by chance where more are sampled
    chance = lambda g: sum(0.5 ** min(sum(x.bit_count() for x in t.words) for t in s) * len(s) for s in g)

    rule = push_not(rule)
    if not blocks(rule):
        if not allow_all_pairs:
            raise ValueError("a rule that negations alone can satisfy blocks nothing: compare all pairs instead (allow_all_pairs)")
        return BlockPlan(((Table(0, 0, (0,) * plan.words),),))
    parts = _flat_and(rule)
    within, ors, nots = [p for p in parts if isinstance(p, Within)], [p for p in parts if isinstance(p, (Or, RecordWithin)) and blocks(p)], [p for p in parts if isinstance(p, Not)]
    groups = ([positive(And(tuple(within)) if len(within) > 1 else within[0])] if within else []) + [positive(o) for o in ors]
    groups.sort(key=chance)
    forbidden = []
    if not_mode == "blocking":
        for n in nots:
            if not isinstance(n.part, Within):
                continue  # only a single attribute can be negated in blocking; the rule itself does the rest
            forbidden.append(structure([n.part]))
    return BlockPlan(tuple(groups[0]), tuple(tuple(g) for g in groups[1:]), tuple(forbidden))


def _or_words(words: list[tuple[int, ...]]) -> list[int]:
    out = [0] * len(words[0])
    for w in words:
        out = [x | y for x, y in zip(out, w, strict=True)]
    return out


def record_plan(plan: SizePlan, k: int = 30, theta: int = 4, delta: float = 0.1, seed: int = 11, tables: int | None = None) -> BlockPlan:
    """Record-level blocking: bits sampled from the whole vector."""
    n = tables or table_count((1 - theta / plan.width) ** k, delta)
    return BlockPlan((tuple(draw_masks(plan, k, n, seed)),))
