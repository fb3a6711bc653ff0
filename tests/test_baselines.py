"""The baselines against plain Python, on a few records."""

import random

import numpy as np
import pyarrow as pa
import pytest
from pyspark.sql import functions as F

from linkforge import experiments
from linkforge.baselines import bloom, minhash, pivot, sparse
from linkforge.functions.normalize import FIELDS, STRIDE, shingle
from linkforge.operators import compact, perturb
from linkforge.plans.sizing import P, VOTER

SCHEMA = "id long, f0 string, f1 string, f2 string, f3 string"
WORDS = ["JOHNSON", "PETERSON", "ANDERSEN", "HOFFMAN", "WISEMAN", "GOODMAN", "MAIN_STREET", "CHURCH_LANE", "STATION_ROAD", "LONDON", "OSLO", "BERGEN"]


def rows(n=40, seed=3):
    rng = random.Random(seed)
    return [(i, rng.choice(WORDS[:6]), rng.choice(WORDS[:6]), rng.choice(WORDS[6:]) + "_" + rng.choice(WORDS), rng.choice(WORDS[9:])) for i in range(n)]


@pytest.fixture(scope="module")
def sets(spark):
    a = spark.createDataFrame(rows(), SCHEMA)
    _, b, _ = perturb.make_pair(a)
    b = spark.createDataFrame([tuple(r) for r in b.collect()] + [(5000 + r[0], *r[1:]) for r in rows(10)], SCHEMA)
    return a, b


def plain(df):
    return {r.id: tuple(r[f] for f in FIELDS) for r in df.collect()}


def pairs(df):
    return {(r.id_a, r.id_b) for r in df.select("id_a", "id_b").collect()}


def grams(record):
    letters = "ABCDEFGHIJKLMNOPQRSTUVWXYZ_"
    return {letters.index(s[k]) * 27 + letters.index(s[k + 1]) for s in record for k in range(len(s) - 1)}


@pytest.mark.parametrize(("prune", "wave", "probe"), [(False, 10, None), (True, 10, None), (True, 3, None), (True, 1, None), (False, 10, 200)])
def test_minhash_table_by_table(sets, prune, wave, probe):
    a, b = sets
    left, right = ({i: grams(r) for i, r in plain(df).items()} for df in sets)
    theta, matched, cand = 0.35, set(), set()
    bound = P if probe is None else P * probe // minhash.UNIVERSE
    gone_a, gone_b = set(), set()
    for perms in minhash.permutations(tables=12):
        key = lambda g, p=perms: tuple(min((x * m + c) % P for x in g) for m, c in p)
        now = set()
        for i, x in left.items():
            for j, y in right.items():
                if i not in gone_a and j not in gone_b and key(x) == key(y) and max(key(x)) <= bound:
                    cand.add((i, j))
                    if 1 - len(x & y) / len(x | y) <= theta:
                        now.add((i, j))
        matched |= now
        if prune:
            gone_a |= {i for i, _ in now}
            gone_b |= {j for _, j in now}
    got, seen = minhash.link(a, b, tables=12, theta=theta, prune=prune, wave=wave, max_probe=probe)
    assert pairs(got) == matched and pairs(seen) == cand and matched


def test_bloom_words_are_the_positions(spark):
    odd = [*rows(5), (90, None, "", "A", "Ünïx-7 B"), (91, "A1_9", "ab", "x y", "B")]
    df = spark.createDataFrame(odd, SCHEMA)
    for r in bloom.embed(df).collect():
        record = next(x for x in odd if x[0] == r.id)[1:]
        bits = {p + 500 * k for k, s in enumerate(record) for i in range(len(s or "") - 1) for p in bloom.gram_positions(s[i : i + 2])}
        assert [r[f"v{w}"] for w in range(bloom.PLAN.words)] == [sum(1 << (p - 60 * w) for p in bits if p // 60 == w) for w in range(bloom.PLAN.words)]


def test_pivot_axes_points_and_pairs(sets):
    a, b = sets
    found = pivot.axes(a.select(*FIELDS).unionByName(b.select(*FIELDS)), 6)
    every = {f: sorted({r[k] for df in sets for r in plain(df).values()}) for k, f in enumerate(FIELDS)}
    for f, own in found.items():
        at = every[f][0]
        for k, x in enumerate(own):
            residual = lambda s, t: pivot.edit_distance(s, t) ** 2 - sum((u - v) ** 2 for u, v in zip(pivot.point(s, own[:k]), pivot.point(t, own[:k]), strict=True))
            assert max(residual(x.p, s) for s in every[f]) == pytest.approx(x.dist) == pytest.approx(residual(x.p, x.q))
            if k == 0:
                assert residual(at, x.p) == pytest.approx(max(residual(at, s) for s in every[f]))
    left, right = ({i: [v for k, f in enumerate(FIELDS) for v in pivot.point(r[k], found[f])] for i, r in plain(df).items()} for df in sets)
    matched, cand = pivot.link(a, b, "PL", d=6, tables=4)
    dim = len(next(iter(left.values())))
    vectors, shifts = pivot.directions(dim, pivot.K, 4)
    bins = lambda x: np.floor((np.array(vectors) @ np.array(x) + np.array(shifts)) / pivot.WIDTH).reshape(4, -1)
    meet = {(i, j) for i, x in left.items() for j, y in right.items() if (bins(x) == bins(y)).all(axis=1).any()}
    assert pairs(cand) == meet and pairs(matched) <= meet and matched.count() > 5


def test_edit_distances_of_a_batch():
    rng = random.Random(5)
    for letters, most in (("ABC_", 9), ("AÜé漢😀\0", 70), ("AB", 150)):
        values = ["".join(rng.choice(letters) for _ in range(rng.randrange(most))) for _ in range(40)] + [""]
        texts = pivot._Texts(pa.array(["skipped", *values])[1:])
        for p in [*values[:3], "", max(values, key=len), "A" * 32, "AB" * 32, "zq"]:
            assert texts.distances(p).tolist() == [pivot.edit_distance(v, p) for v in values]


@pytest.mark.parametrize("long", ["", "X" * 300])
def test_axes_scan_each_distinct_string_once(spark, monkeypatch, long):
    strings = [(w + long * (k == 3), None if k % 2 else w[::-1]) for k, w in enumerate(WORDS * 50)]
    written, materialize = [], pivot.materialize
    monkeypatch.setattr(pivot, "materialize", lambda df, *a, **k: (written.append(materialize(df, *a, **k)), written[-1])[1])
    found = pivot.axes(spark.createDataFrame(strings, "x string, y string"), 6)
    most = sum(len({s[k] for s in strings} - {None}) for k in range(2))
    assert written and all(w.count() <= most for w in written)
    for k, f in enumerate("xy"):
        own, every = found[f], {s[k] for s in strings} - {None}
        residual = lambda s, t, at: max(pivot.edit_distance(s, t) ** 2 - sum((u - v) ** 2 for u, v in zip(pivot.point(s, at), pivot.point(t, at), strict=True)), 0.0)
        assert len(own) == 6 and all(max(residual(x.p, s, own[:n]) for s in every) == pytest.approx(x.dist) for n, x in enumerate(own))


def test_near_pairs(spark):
    rng = np.random.default_rng(1)
    x = rng.normal(size=(60, 8)) / 3
    df = spark.createDataFrame([(k, v.tolist()) for k, v in enumerate(x)], "id long, x array<double>")
    got = {(r.id_a, r.id_b): r.distance for r in pivot.near_pairs(df, "x", 8, 0.9, tables=60, group=50).collect()}
    want = {(i, j): float(np.linalg.norm(x[i] - x[j])) for i in range(60) for j in range(i + 1, 60) if np.linalg.norm(x[i] - x[j]) <= 0.9}
    assert set(got) <= set(want) and len(got) >= 0.9 * len(want) and all(abs(got[p] - want[p]) < 1e-9 for p in got)


def test_only_near_pairs_leave_their_buckets(spark, monkeypatch):
    x = np.random.default_rng(4).normal(size=(80, 8)) / 3
    df = spark.createDataFrame([(k, v.tolist()) for k, v in enumerate(x)], "id long, x array<double>")
    near, written = {(i, j) for i in range(80) for j in range(i + 1, 80) if np.linalg.norm(x[i] - x[j]) <= 0.9}, []
    keep = lambda df, *a, **k: (written.append(materialize(df, *a, **k)), written[-1])[1]
    materialize = pivot.materialize
    monkeypatch.setattr(pivot, "materialize", keep)
    small = sorted(pivot.near_pairs(df, "x", 8, 0.9, tables=6, group=7).collect())
    assert written and all({(r.id_a, r.id_b) for r in w.collect()} <= near for w in written if "id_a" in w.columns)
    assert small == sorted(pivot.near_pairs(df, "x", 8, 0.9, tables=6).collect()) and len(small) == len({r[:2] for r in small})


def test_sparse_pairs(sets):
    left, right = ({i: {k * 729 + g for k, s in enumerate(r) for g in grams((s,))} for i, r in plain(df).items()} for df in sets)
    meet = {(i, j) for i, x in left.items() for j, y in right.items() if any(x & set(p) == y & set(p) for p in sparse.draw_positions())}
    out = sparse.link(*sets).collect()
    assert {(r.id_a, r.id_b) for r in out} == meet and len(out) == len(meet)
    assert {(r.id_a, r.id_b) for r in out if r.matched} == {(i, j) for i, j in meet if len(left[i] ^ right[j]) <= 4}


def test_every_method_runs_with_published_parameters(monkeypatch, sets):
    asked = {}
    monkeypatch.setattr(pivot, "link", lambda a, b, scheme, d=pivot.D, tables=None: asked.setdefault(scheme, (d, tables or pivot.TABLES[scheme])) and (a.selectExpr("id as id_a", "id as id_b"),) * 2)
    for scheme in ("PL", "PH"):
        experiments.classified("pivot-euclid", *sets, scheme)
    assert asked == {"PL": (20, 29), "PH": (20, 194)}


def test_ids_that_would_collide_stop_the_query(spark):
    long = spark.createDataFrame([(1, "abcdef " * (8 * STRIDE + 8))], "doc_id long, text string")
    with pytest.raises(Exception, match="more records"):
        shingle(long).agg(F.max("id")).collect()
    big = spark.createDataFrame([(perturb.COPY + 2 * k, "JOHNSON", "A", "B", "C") for k in range(20)], SCHEMA)
    with pytest.raises(Exception, match="too large"):
        perturb.perturbed(big).collect()
    small = spark.createDataFrame(rows(), SCHEMA)
    ids = [r.id for r in perturb.perturbed(small, copies=3).collect()]
    assert len(ids) == len(set(ids)) and min(ids) >= perturb.COPY


def test_words_are_never_null_and_embedded_once(spark, sf):
    assert not any(f.nullable for f in compact.embed(spark.createDataFrame(rows(), SCHEMA), VOTER).schema if f.name != "id")
    a, b, _ = perturb.make_pair(spark.createDataFrame(rows(), SCHEMA))
    matches = experiments.light_matches(compact.embed(a, VOTER), compact.embed(b, VOTER), VOTER)
    plan = matches._jdf.queryExecution().optimizedPlan().toString()
    assert plan.count("aggregate(") <= 3 * sum((x.offset + x.m - 1) // 60 - x.offset // 60 + 1 for x in VOTER.attributes)  # A, and B's two parts
