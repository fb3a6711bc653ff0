import pytest
from pyspark.sql import functions as F

from linkforge import experiments, queries
from linkforge.functions import qgram
from linkforge.operators import compact, exact, linkage, metrics, perturb, tiles
from linkforge.operators.components import connected_components
from linkforge.plans import rulelsh, rules
from linkforge.plans.sizing import VOTER
from linkforge.session import materialize

SCHEMA = "id long, f0 string, f1 string, f2 string, f3 string"
ROWS = [(i, f"{a}SON", f"{b}MAN", f"{c}_STREET_{a}", f"{b}TOWN") for i, (a, b, c) in enumerate((a, b, c) for a in ("JOHN", "PETER", "ANDER", "HENDRIK") for b in ("HOFF", "WISE", "GOOD") for c in ("MAIN", "CHURCH", "STATION"))]


def frames(spark):
    a = spark.createDataFrame(ROWS, SCHEMA)
    return a, perturb.make_pair(a)


def pairs(df):
    return {(r["id_a"], r["id_b"]) for r in df.select("id_a", "id_b").collect()}


def test_worked_examples(spark):
    rows = [("JONES", "JONAS", 4, 0.667), ("JONES", "JONS", 3, None), ("JONES", "JONEAS", 3, None), ("SHANNEN", "SHENNEN", 3, None), ("WASHINGTON", "WASHANGTON", 4, 0.364)]
    df = spark.createDataFrame(rows, "a string, b string, h int, j double").withColumns({"x": qgram.gram_set("a"), "y": qgram.gram_set("b")})
    for r in df.select("h", "j", qgram.sparse_distance(F.col("x"), F.col("y")).alias("d"), F.round(qgram.jaccard_distance(F.col("x"), F.col("y")), 3).alias("k")).collect():
        assert r.h == r.d and r.j in (None, r.k)
    one = spark.range(1).select(qgram.gram_set(F.lit("JOHN")).alias("g"), qgram.gram_set(F.lit("J")).alias("e"), qgram.gram_set(F.lit(None).cast("string")).alias("n")).first()
    assert set(one.g) == {248, 371, 195} and one.e == [] and one.n == []


def test_embeddings_agree_and_take_nulls(spark):
    a = spark.createDataFrame([*ROWS, (99, None, "A", "", "XY")], SCHEMA)
    x = sorted(map(tuple, compact.embed(a, VOTER).collect()))
    assert x == sorted(map(tuple, compact.embed_agg(a, VOTER).collect())) == sorted(map(tuple, compact.embed_arrow(a, VOTER).collect()))


def test_dedup_variants_agree_and_blocking_is_a_subset(spark):
    a, (_, b, truth) = frames(spark)
    va, vb = materialize(compact.embed(a, VOTER)), materialize(compact.embed(b, VOTER))
    block = rulelsh.record_plan(VOTER, tables=4, k=20)
    found = pairs(linkage.candidates(va, vb, block))
    assert found == pairs(linkage.candidates(va, vb, block, dedup="distinct")) == pairs(linkage.candidates(va, vb, block, dedup="iterative")) == pairs(linkage.candidates(va, vb, block, salt=3))
    swapped = {(y, x) for x, y in pairs(linkage.candidates(vb, va, block))}
    assert swapped == found
    assert pairs(linkage.candidates(va, vb, rulelsh.record_plan(VOTER, tables=2, k=20))) <= found


def test_rules_find_what_their_parts_find(spark):
    a, (_, b, _) = frames(spark)
    va, vb = materialize(compact.embed(a, VOTER)), materialize(compact.embed(b, VOTER))
    either = pairs(linkage.candidates(va, vb, rulelsh.compile(rules.E2, VOTER)))
    for g in rulelsh.compile(rules.E2, VOTER).generators:
        assert pairs(linkage.candidates(va, vb, rulelsh.BlockPlan((g,)))) <= either
    loose = pairs(linkage.candidates(va, vb, rulelsh.compile(rules.E3, VOTER)))
    assert pairs(linkage.candidates(va, vb, rulelsh.compile(rules.E3, VOTER, not_mode="blocking"))) <= loose


def test_waves_equal_one_join(spark):
    a, (_, b, _) = frames(spark)
    block = rulelsh.record_plan(VOTER)
    assert pairs(linkage.link_waves(a, b, VOTER, block, rules.RecordWithin(4), 4)) == pairs(linkage.link(a, b, VOTER, block, rules.RecordWithin(4)))


def test_empty_sides(spark):
    a = spark.createDataFrame([], SCHEMA)
    assert linkage.link(a, a, VOTER, rulelsh.record_plan(VOTER), rules.RecordWithin(4)).count() == 0


def test_perturbed_pairs_are_within_the_bound(spark):
    a = spark.createDataFrame(ROWS, SCHEMA)
    _, b, truth = perturb.make_pair(a)
    v = compact.embed(a, VOTER).select(F.col("id").alias("id_a"), F.col("v0").alias("a0"), F.col("v1").alias("a1"))
    w = compact.embed(b, VOTER).select(F.col("id").alias("id_b"), F.col("v0").alias("b0"), F.col("v1").alias("b1"))
    far = truth.join(v, "id_a").join(w, "id_b").filter(~rules.RecordWithin(4).to_column(VOTER)).count()
    assert far == 0 and truth.count() > 5


def test_components(spark):
    edges = [(i, i + 1) for i in range(30)] + [(100, 101), (105, 101), (7, 7)]
    got = {r.node: r.component for r in connected_components(spark.createDataFrame(edges, "a long, b long"), "a", "b").collect()}
    assert got == {**dict.fromkeys(range(31), 0), 100: 100, 101: 100, 105: 100}
    assert connected_components(spark.createDataFrame([], "a long, b long"), "a", "b").count() == 0


def test_dedupe_and_one_to_one(spark):
    a = spark.createDataFrame([(1, "JOHNSON", "HOFFMAN", "MAIN_STREET", "HOFFTOWN"), (2, "JOHNSON", "HOFFMAN", "MAIN_STREET", "HOFFTOWN"), (3, "PETERSON", "WISEMAN", "CHURCH_LANE", "LONDON")], SCHEMA)
    got = {r.id: r.cluster for r in linkage.dedupe(a, VOTER, rulelsh.record_plan(VOTER), rules.RecordWithin(4)).collect()}
    assert got == {1: 1, 2: 1, 3: 3}
    p = spark.createDataFrame([(1, 10, 0), (1, 11, 1), (2, 10, 1), (2, 11, 2)], "id_a long, id_b long, d0 int")
    assert pairs(linkage.one_to_one(p)) == {(1, 10), (2, 11)}


def test_one_to_one_leaves_no_pair_of_a_group_of_equals(spark):
    p = spark.range(60).crossJoin(spark.range(60).toDF("b")).selectExpr("id as id_a", "100 + b as id_b", "0 as d0")
    got = pairs(linkage.one_to_one(p))
    assert len(got) == len({x for x, _ in got}) == len({y for _, y in got}) == 60


def test_block_join_has_no_python_and_broadcasts_masks_only(spark):
    a, (_, b, _) = frames(spark)
    plan = linkage.link(a, b, VOTER, rulelsh.record_plan(VOTER), rules.RecordWithin(4))._jdf.queryExecution().executedPlan().toString()
    assert "Python" not in plan and "Arrow" not in plan and "CartesianProduct" not in plan


@pytest.mark.parametrize(("rule", "how"), [(rules.E1, {}), (rules.E2, {"or_tables": "joint"}), (rules.E2, {}), (rules.E3, {"not_mode": "blocking"}), (rules.E3, {}), (rules.DNF, {}), (rules.CNF, {"or_tables": "joint"})])
def test_rule_blocking_is_what_the_masks_say(spark, rule, how):
    a, (_, b, _) = frames(spark)
    block = rulelsh.compile(rule, VOTER, **how)
    va, vb = compact.embed(a, VOTER), compact.embed(b, VOTER)
    left, right = ({r.id: (r.v0, r.v1) for r in v.collect()} for v in (va, vb))
    meets = lambda x, y, s: any(all((p ^ q) & m == 0 for p, q, m in zip(x, y, t.words, strict=True)) for t in s)
    want = {(i, j) for i, x in left.items() for j, y in right.items() if any(meets(x, y, g) for g in block.generators) and all(any(meets(x, y, g) for g in group) for group in block.required) and not any(meets(x, y, s) for s in block.forbidden)}
    assert pairs(linkage.candidates(va, vb, block)) == want
    near = lambda x, y, i: sum(((p ^ q) & m).bit_count() for p, q, m in zip(x, y, VOTER.attribute_mask(i), strict=True))

    def holds(r, x, y):
        if isinstance(r, rules.Within):
            return near(x, y, r.attr) <= r.theta
        if isinstance(r, rules.Not):
            return not holds(r.part, x, y)
        return (all if isinstance(r, rules.And) else any)(holds(p, x, y) for p in r.parts)

    assert pairs(linkage.link(a, b, VOTER, block, rule)) == {(i, j) for i, j in want if holds(rule, left[i], right[j])}


def vectors_of(spark):
    a, (_, b, truth) = frames(spark)
    return materialize(compact.embed(a, VOTER)), materialize(compact.embed(b, VOTER)), truth


def test_broadcast_takes_a_large_side_in_parts(spark, monkeypatch):
    va, vb, _ = vectors_of(spark)
    block = rulelsh.record_plan(VOTER)
    want = pairs(linkage.candidates(va, vb, block))
    monkeypatch.setattr(linkage, "BROADCAST_ROWS", 10 * len(block.tables()))
    assert pairs(linkage.candidates(va, vb, block, strategy="broadcast")) == want


def test_rows_of_single_pairs_are_not_compared(spark):
    va, vb, _ = vectors_of(spark)
    plan = lambda how: linkage.candidates(va, vb, rulelsh.record_plan(VOTER), dedup=how)._jdf.queryExecution().optimizedPlan().toString()
    assert "Union" in plan("distinct") and plan("iterative").count("LeftAnti") == 0


def test_all_pairs_within_a_distance_are_joined_by_parts(spark):
    va, vb, _ = vectors_of(spark)
    found = exact.hamming_pairs(va, vb, VOTER, rules.RecordWithin(4))
    left, right = ({r.id: (r.v0, r.v1) for r in v.collect()} for v in (va, vb))
    assert pairs(found) == {(i, j) for i, x in left.items() for j, y in right.items() if sum((p ^ q).bit_count() for p, q in zip(x, y, strict=True)) <= 4}
    assert "h#" in found._jdf.queryExecution().optimizedPlan().toString().split("Join Inner, (", 1)[1]


def test_pairs_that_do_not_match_are_not_shuffled(spark):
    va, vb, truth = vectors_of(spark)
    all_ = linkage.classify(linkage.candidates(va, vb, rulelsh.record_plan(VOTER, k=5)), VOTER, rules.RecordWithin(4))
    rows = [(r.id_a, r.id_b, r.matched) for r in all_.collect()]
    true = pairs(truth)
    one = experiments.counted(all_, truth).first()
    assert (one.n_cand, one.n_found) == (len(rows), sum(m and (i, j) in true for i, j, m in rows)) and any(not m for *_, m in rows)
    assert experiments.counted(all_.filter("false"), truth).first()[:] == (0, 0)
    parts = [linkage.classify(w, VOTER, rules.RecordWithin(4)) for w in linkage.waves(va, vb, rulelsh.record_plan(VOTER, k=5, tables=5), 2)]
    whole = linkage.classify(linkage.candidates(va, vb, rulelsh.record_plan(VOTER, k=5, tables=5)), VOTER, rules.RecordWithin(4))
    assert experiments.measured(parts, va, vb, truth, "m", "PL").collect() == experiments.measured(whole, va, vb, truth, "m", "PL").collect()


def test_whether_vectors_make_a_candidate(spark):
    va, vb, _ = vectors_of(spark)
    every = va.selectExpr("id as id_a", "v0 as a0", "v1 as a1").crossJoin(vb.selectExpr("id as id_b", "v0 as b0", "v1 as b1"))
    for block in (rulelsh.record_plan(VOTER), rulelsh.compile(rules.CNF, VOTER), rulelsh.compile(rules.E3, VOTER, not_mode="blocking")):
        assert pairs(every.filter(linkage.is_candidate(block))) == pairs(linkage.candidates(va, vb, block))


def test_a_freed_write_leaves_no_shuffle_files(spark):
    files = lambda: spark._jsparkSession.sparkContext().env().blockManager().diskBlockManager().getAllFiles().mkString(" ").count("shuffle_")
    before = files()
    cut = materialize(spark.range(1000).repartition(3, "id"), free=True)
    assert files() <= before and cut.count() == 1000
    assert spark.conf.get("spark.sql.classic.shuffleDependency.fileCleanup.enabled") == "false"


def test_candidates_of_vectors_are_counted_without_a_shuffle_of_pairs(spark, monkeypatch):
    va, vb, truth = vectors_of(spark)
    for block, rule in ((rulelsh.record_plan(VOTER, k=8, tables=7), rules.RecordWithin(4)), (rulelsh.compile(rules.E3, VOTER, not_mode="blocking"), rules.E3)):
        whole = experiments.measured(linkage.classify(linkage.candidates(va, vb, block), VOTER, rule), va, vb, truth, "m", "PL").collect()
        seen = []
        monkeypatch.setattr(experiments, "materialize", lambda df, *a, seen=seen, **k: (seen.append(df._jdf.queryExecution().optimizedPlan().toString()), materialize(df, *a, **k))[1])
        assert experiments.measured_vectors(va, vb, truth, VOTER, block, rule, "m", "PL").collect() == whole
        monkeypatch.undo()
        assert len(seen) > 2 and not any("Aggregate [id_a" in plan for plan in seen)


def test_tests_on_a_pair_are_the_same_written_out_and_folded(spark, monkeypatch):
    va, vb, _ = vectors_of(spark)
    block = rulelsh.record_plan(VOTER, k=8, tables=7)
    plan = lambda df: df._jdf.queryExecution().optimizedPlan().toString()
    written = linkage.candidates(va, vb, block)
    assert "exists(" not in plan(written)
    rows = sorted(written.collect())
    assert len(rows) == len({r[:2] for r in rows})
    monkeypatch.setattr(linkage, "WRITTEN_OUT", 0)
    folded = linkage.candidates(va, vb, block)
    assert "exists(" in plan(folded) and sorted(folded.collect()) == rows
    assert sorted(r for w in linkage.waves(va, vb, block, 3) for r in w.collect()) == rows


def test_timed_work_frees_its_shuffle_files(spark, monkeypatch):
    conf, asked = "spark.sql.classic.shuffleDependency.fileCleanup.enabled", []
    frame = spark.range(1000).repartition(3, "id")
    monkeypatch.setattr(type(frame.write), "save", lambda self, *a, **k: asked.append(spark.conf.get(conf)))
    assert metrics.timed(frame) >= 0 and asked == ["true"] and spark.conf.get(conf) == "false"


@pytest.mark.parametrize(("rule", "how"), [(rules.E2, {"or_tables": "joint"}), (rules.parse("f3<=10 AND NOT f0<=4"), {"not_mode": "blocking"}), (rules.CNF, {}), (rules.parse("record<=8 OR f3<=2"), {})])
def test_tiles_give_the_pairs_of_the_join_once(spark, rule, how):
    va, vb, _ = vectors_of(spark)
    block = rulelsh.compile(rule, VOTER, **how)
    want = sorted(map(tuple, linkage.classify(linkage.candidates(va, vb, block), VOTER, rule).filter("matched").select("id_a", "id_b").collect()))
    for side in (3, 8192):
        assert want and sorted(map(tuple, tiles.matched_pairs(va, vb, VOTER, block, rule, side).collect())) == want


def test_only_matches_leave_the_buckets_of_rule_or_pairs(spark, sf):
    plan = queries.queries()["rule_or_pairs"](spark, sf)._jdf.queryExecution().optimizedPlan().toString()
    assert "MapInArrow" in plan and "Join Inner, (h" not in plan


def test_sweep_k_makes_candidates_of_all_tables_of_a_k(spark, sf, monkeypatch):
    """The light sweep blocks by candidates() with the K's own table count and classifies them, rather than by parts of the tables (F12)."""
    made, graded = [], []
    candidates, classify = linkage.candidates, linkage.classify
    monkeypatch.setattr(linkage, "candidates", lambda a, b, block, **how: made.append(len(block.tables())) or candidates(a, b, block, **how))
    monkeypatch.setattr(linkage, "classify", lambda p, plan, rule: graded.append(rule) or classify(p, plan, rule))
    rows = experiments.sweep_k(spark, sf, (20, 40)).collect()
    assert made == [4, 8] == sorted(r["tables"] for r in rows)
    assert graded == [rules.RecordWithin(experiments.LIGHT)] * 2
