"""Candidates compared in cells against the blocking joins."""

from functools import reduce

import pytest
from pyspark.sql import DataFrame
from pyspark.sql import functions as F

from linkforge import experiments, queries_surface
from linkforge.baselines import bloom
from linkforge.operators import cells, linkage
from linkforge.operators.compact import embed
from linkforge.plans import rulelsh, rules
from linkforge.plans.sizing import VOTER
from linkforge.session import materialize

_LEFT, _RIGHT = rulelsh.compile(rules.And((rules.Within(0, 4), rules.Within(1, 4))), VOTER), rulelsh.record_plan(VOTER, k=20, theta=16)
CASES = {
    "a_few_tables": (VOTER, rulelsh.record_plan(VOTER, k=12), rules.RecordWithin(4), {}),
    "many_tables": (VOTER, rulelsh.compile(rules.E1, VOTER), rules.E1, {}),
    "blocks": (VOTER, rulelsh.record_plan(VOTER, k=20, theta=16), rules.Or((rules.E1, rules.Not(rules.Within(3, 9)))), {"blocks": (3, 2, 4)}),
    "required": (VOTER, rulelsh.BlockPlan(_LEFT.generators, (_RIGHT.generators,)), rules.E1, {}),
    "forbidden": (VOTER, rulelsh.BlockPlan(_LEFT.generators, (), _RIGHT.generators), rules.E1, {}),
    "wide_by_key": (bloom.PLAN, bloom.block_plan("PL"), bloom.RULES["PL"], {}),
    "wide_in_tiles": (bloom.PLAN, bloom.block_plan("PL"), bloom.RULES["PL"], {"side": 2}),
    "wide_in_blocks": (bloom.PLAN, bloom.block_plan("PL"), bloom.RULES["PL"], {"blocks": (2, 3, 2)}),
}


@pytest.fixture(scope="module")
def sides(spark, sf):
    a, b, _ = experiments.pair(spark, sf, "PH")
    keep = lambda x: x.filter(F.pmod(F.xxhash64("f0"), F.lit(3)) == 0)
    return {plan: [materialize(how(keep(x), plan), "vectors") for x in (a, b)] for plan, how in ((VOTER, embed), (bloom.PLAN, bloom.embed))}


@pytest.mark.parametrize("name", CASES)
def test_compared(sides, name, monkeypatch):
    plan, block, rule, how = CASES[name]
    monkeypatch.setattr(cells, "AT_ONCE", 500)
    monkeypatch.setattr(cells, "MATRIX", 60)
    a, b = sides[plan]
    parts = list(cells.compared(a, b, plan, block, rule, **how))
    assert len(parts) == (4 if name in ("wide_by_key", "wide_in_tiles") else 1)
    rows = reduce(DataFrame.unionByName, parts).collect()
    want = linkage.classify(linkage.candidates(a, b, block), plan, rule).collect()
    found = [(r["id_a"], r["id_b"]) for r in rows if r["id_a"] is not None]
    assert found and len(set(found)) == len(found)
    assert set(found) == {(r["id_a"], r["id_b"]) for r in want if r["matched"]}
    assert sum(r["n"] for r in rows) == len(want)


def test_bloom_embedding_of_odd_records(spark):
    rows = [(1, "JONES", None, "A", "ÄB C"), (2, "", "AB", "X Y-Z", "1950"), (3, "a", "éé", "jones", "😀A"), (4, None, None, None, None)]
    got = {r["id"]: r for r in bloom.embed(spark.createDataFrame(rows, "id long, f0 string, f1 string, f2 string, f3 string")).collect()}
    for id_, *fields in rows:
        bits = {p + 500 * k for k, s in enumerate(fields) for i in range(len(s or "") - 1) for p in bloom.gram_positions(s[i : i + 2])}
        assert bits == {w * 60 + p for w in range(bloom.PLAN.words) for p in range(60) if got[id_][f"v{w}"] >> p & 1}


def test_bloom_measures_are_compared_in_cells(spark, sf, monkeypatch):
    """The wide vectors of quality_bloom_* go to their buckets once a table, without their key words (F1, F2)."""
    monkeypatch.setattr(linkage, "raw_pairs", lambda *a, **k: pytest.fail("rows of wide vectors are joined"))
    assert experiments.method_quality(spark, sf, "bloom").first()["pc"] > 0.8


def test_cnf_intersect_compares_in_buckets(spark, sf, monkeypatch):
    """No candidate leaves its bucket but those that both parts match (F3)."""
    x, y = (set(map(tuple, p.collect())) for p in queries_surface._branches(spark, sf, (queries_surface._LEFT, queries_surface._RIGHT)))
    monkeypatch.setattr(linkage, "candidates", lambda *a, **k: pytest.fail("candidates are joined"))
    assert set(map(tuple, queries_surface.cnf_intersect(spark, sf).collect())) == x & y != set()


def test_heavy_sweep_compares_in_cells(spark, sf, monkeypatch):
    """Index rows of 42 tables and more are not joined (F5)."""
    monkeypatch.setattr(linkage, "raw_pairs", lambda *a, **k: pytest.fail("index rows are joined"))
    monkeypatch.setattr(linkage, "_met", lambda *a, **k: pytest.fail("index rows are joined"))
    rows = experiments.sweep_k(spark, sf, (30, 40), "PH").collect()
    assert [(r["method"], r["tables"]) for r in rows] == [("k=30", 182), ("k=40", 782)] and all(r["pc"] > 0.8 for r in rows)
