"""Published numbers and closed forms; no Spark."""

import random

import pytest

from linkforge.baselines import pivot
from linkforge.functions.qgram import alpha, threshold_for
from linkforge.operators import metrics
from linkforge.plans import bitlsh, rulelsh, rules, sizing

V = sizing.make_plan([5.1, 5.0, 20.0, 7.2])
D = sizing.make_plan([4.8, 6.2, 64.8, 3.0], (5, 5, 12, 5))


def test_sizes():
    assert [a.m for a in V.attributes] == [15, 15, 68, 22] and V.width == 120
    assert [a.m for a in D.attributes] == [14, 19, 226, 8] and D.width == 267
    assert (sizing.exact_size(20), sizing.exact_size(64.8)) == (184, 2047)
    assert metrics.embedding_bits(V) == {"sparse": 2704, "compact": 120}


def test_table_counts():
    assert bitlsh.table_count(bitlsh.table_prob(4, 120, 30)) == 6
    assert bitlsh.table_count(bitlsh.table_prob(4, 267, 30)) == 3
    assert (rulelsh.tables_for(rules.E1, V), rulelsh.tables_for(rules.E1, D)) == (178, 62)
    assert rulelsh.tables_for(rules.E2, V) == 7
    assert rulelsh.tables_for(rules.Within(0, 4), V) == 10
    assert rulelsh.tables_for(rules.Not(rules.Within(1, 4)), V) == 2
    assert bitlsh.table_count(bitlsh.table_prob(45, 2000, 30)) == 4
    assert [bitlsh.table_count(pivot.collision_prob(t) ** 5) for t in (4.5, 7.7)] == [29, 194]


@pytest.mark.parametrize(("k", "pl", "ph"), [(20, 4, 40), (25, 5, 82), (30, 6, 168), (35, 7, 344), (40, 8, 704)])
def test_k_sweep(k, pl, ph):
    assert (bitlsh.table_count(bitlsh.table_prob(4, 120, k)), bitlsh.table_count(bitlsh.table_prob(16, 120, k))) == (pl, ph)


def test_r_sweep():
    widths = [sizing.make_plan([5.1, 5.0, 20.0, 7.2], r=r).width for r in (1 / 2, 1 / 3, 1 / 4, 1 / 5, 1 / 10)]
    assert widths == [87, 120, 153, 186, 353]
    assert [bitlsh.table_count(bitlsh.table_prob(4, w, 35)) for w in widths] == [11, 7, 5, 4, 3]


def test_alpha():
    assert (alpha("sub"), alpha("ins"), alpha("del"), alpha("sub", 3)) == (4, 3, 3, 6)
    assert threshold_for({"sub": 2}) == 8


def test_collisions_match_the_expectation():
    rng, m, b = random.Random(5), 68, 20
    seen = [b - len({(a * x + c) % sizing.P % m for x in rng.sample(range(729), b)}) for a, c in (sizing.draw_affine(rng) for _ in range(4000))]
    assert abs(sum(seen) / len(seen) - sizing.expected_collisions(b, m)) < 0.1


def test_masks_are_nested_and_restricted():
    few, many = bitlsh.draw_masks(V, 4, 2), bitlsh.draw_masks(V, 4, 6)
    assert many[:2] == few
    block = rulelsh.compile(rules.E1, V)
    assert len(block.tables()) == 178
    f3 = V.attribute_mask(3)
    assert all(not (t.words[w] & f3[w]) for t in block.tables() for w in range(V.words))


def test_recall_follows_the_analytic_chance():
    rng, plan = random.Random(2), sizing.VOTER
    for u in (3, 4):
        hits = n = 0
        for seed in range(30):
            masks = bitlsh.draw_masks(plan, 30, 6, seed)
            for _ in range(100):
                flips = plan.mask(rng.sample(range(plan.width), u))
                n += 1
                hits += any(all(f & m == 0 for f, m in zip(flips, t.words, strict=True)) for t in masks)
        p = bitlsh.recall(bitlsh.table_prob(u, plan.width, 30), 6)
        assert abs(hits / n - p) < 0.04


def test_rules():
    r = rules.parse("f0<=4 AND NOT (f1<=4 OR record<=8)")
    assert r == rules.And((rules.Within(0, 4), rules.Not(rules.Or((rules.Within(1, 4), rules.RecordWithin(8))))))
    assert len(rulelsh.compile(rules.E2, V, or_tables="joint").generators) == 2
    cnf = rulelsh.compile(rules.CNF, V)
    assert len(cnf.generators) == 2 and len(cnf.required) == 1
    assert len(rulelsh.compile(rules.E3, V, not_mode="blocking").forbidden) == 1
    with pytest.raises(ValueError):
        rulelsh.compile(rules.Not(rules.Within(0, 4)), V)
    assert rulelsh.compile(rules.Not(rules.Within(0, 4)), V, allow_all_pairs=True).tables()[0].words == (0, 0)
    nested = rules.parse("(f0<=4 AND (f1<=4 OR f2<=8)) OR NOT (NOT f2<=8 OR f3<=4)")
    assert len(rulelsh.compile(nested, V).generators) == 2
    assert rulelsh.push_not(rules.parse("NOT (f0<=4 AND NOT f1<=4)")) == rules.Or((rules.Not(rules.Within(0, 4)), rules.Within(1, 4)))
