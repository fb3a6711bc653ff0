"""The experiments' record sets, links and measures on the given tables."""

from __future__ import annotations

import time
from collections.abc import Iterable
from functools import reduce

from pyspark.sql import DataFrame, SparkSession
from pyspark.sql import functions as F

from linkforge.baselines import bloom, minhash, pivot, sparse
from linkforge.functions import normalize as N
from linkforge.functions.normalize import FIELDS
from linkforge.operators import cells
from linkforge.operators import linkage as L
from linkforge.operators import metrics as M
from linkforge.operators import perturb
from linkforge.operators.compact import embed
from linkforge.plans import bitlsh, rulelsh, rules
from linkforge.plans.sizing import PLANS, VOTER, SizePlan, make_plan
from linkforge.session import freeing_shuffles, materialize

Frames = tuple[DataFrame, DataFrame, DataFrame]
#: Record-level threshold of the light scheme (one edit anywhere) and of record-level blocking under the heavy one.
LIGHT, HEAVY = 4, 16
METHODS = ("compact", "bloom", "minhash-prune", "minhash", "pivot-euclid")


def records(spark: SparkSession, d: str, profile: str = "voter") -> DataFrame:
    """The distinct records, written once: what an experiment makes of them reads them from there."""
    return materialize(N.distinct_records(N.shingle(spark.read.parquet(f"{d}/documents.parquet"), profile)), "records", free=True)


def pair(spark: SparkSession, d: str, scheme: str = "PL", profile: str = "voter", ops: tuple[str, ...] = perturb.OPS, seed: int = 0) -> Frames:
    """(A, B, truth)."""
    return perturb.make_pair(records(spark, d, profile), scheme, 1, ops, seed)


def made(spark, d, scheme="PL", ops=perturb.OPS) -> DataFrame:
    a, _ = perturb.split_halves(records(spark, d))
    x = perturb.perturbed(a, scheme, 1, ops)
    return x.select("id_a", F.col("id").alias("id_b"), *FIELDS, F.array_join("ops", ",").alias("ops"), F.array_join(F.col("attrs").cast("array<string>"), ",").alias("attrs"))


def vectors(spark, d, scheme="PL", profile="voter", plan: SizePlan | None = None, ops=perturb.OPS) -> Frames:
    """(vectors of A, vectors of B, truth); vectors are written once."""
    a, b, t = pair(spark, d, scheme, profile, ops)
    plan = plan or PLANS[profile]
    return materialize(embed(a, plan), "vectors"), materialize(embed(b, plan), "vectors"), t


def light_matches(va: DataFrame, vb: DataFrame, plan: SizePlan) -> DataFrame:
    return L.classify(L.candidates(va, vb, rulelsh.record_plan(plan)), plan, rules.RecordWithin(LIGHT)).filter("matched").drop("matched")


def record_matches(spark, d, scheme="PL", profile="voter") -> DataFrame:
    """Record-level blocking and a record-level threshold: one edit anywhere."""
    va, vb, _ = vectors(spark, d, scheme, profile)
    return light_matches(va, vb, PLANS[profile])


def matches_and_truth(spark, d, scheme="PL", profile="voter") -> tuple[DataFrame, DataFrame]:
    va, vb, t = vectors(spark, d, scheme, profile)
    return light_matches(va, vb, PLANS[profile]), t


def setting(scheme: str, plan: SizePlan) -> tuple[rules.Rule, rulelsh.BlockPlan]:
    """The rule and the blocking of the compact method under a scheme."""
    if scheme == "PL":
        return rules.RecordWithin(LIGHT), rulelsh.record_plan(plan, theta=LIGHT)
    return rules.E1, rulelsh.compile(rules.E1, plan)


def classified(method: str, a: DataFrame, b: DataFrame, scheme: str = "PL", profile: str = "voter") -> DataFrame:
    """(id_a, id_b, matched) of a method's candidate pairs, with the published parameters of the scheme."""
    if method == "compact":
        plan = PLANS[profile]
        rule, block = setting(scheme, plan)
        return L.classify(L.candidates(embed(a, plan), embed(b, plan), block), plan, rule).select("id_a", "id_b", "matched")
    if method == "bloom":
        va, vb = materialize(bloom.embed(a), "vectors"), materialize(bloom.embed(b), "vectors")
        return L.classify(L.candidates(va, vb, bloom.block_plan(scheme)), bloom.PLAN, bloom.RULES[scheme]).select("id_a", "id_b", "matched")
    if method.startswith("minhash"):
        theta = minhash.THETA[scheme]
        _, cand = minhash.link(a, b, tables=minhash.TABLES[scheme], theta=theta, prune=method == "minhash-prune", max_probe=MAX_PROBE if method == "minhash-truncated" else None)
        return cand.select("id_a", "id_b", (F.col("jaccard") <= theta).alias("matched"))
    if method == "sparse":
        return sparse.link(a, b)
    if method == "pivot-euclid":
        found, cand = pivot.link(a, b, scheme)
        return cand.join(found.withColumn("m", F.lit(True)), ["id_a", "id_b"], "left").select("id_a", "id_b", F.col("m").isNotNull().alias("matched"))
    raise ValueError(method)


#: Places of a permutation that truncated MinHash looks at, of 729.
MAX_PROBE = 182


def method_quality(spark, d, method: str, scheme: str = "PL", profile: str = "voter", ops=perturb.OPS) -> DataFrame:
    a, b, t = pair(spark, d, scheme, profile, ops)
    return method_measured(method, a, b, t, scheme, profile)


def compare(spark, d, profile: str = "voter", methods=("compact", "bloom", "minhash-prune", "pivot-euclid"), schemes=perturb.SCHEMES) -> DataFrame:
    """PC, PQ and RR of every method under every scheme on one record set, all of it written as it is found."""
    out = None
    for scheme in schemes:
        a, b, t = pair(spark, d, scheme, profile)
        for method in methods:
            one = materialize(method_measured(method, a, b, t, scheme, profile), "quality", free=True)
            out = one if out is None else out.unionByName(one)
    return out.withColumn("profile", F.lit(profile))


def counted(pairs: DataFrame, t: DataFrame) -> DataFrame:
    """(n_cand, n_found) of classified candidates. Pairs that don't match are counted where they are found, all under null ids, so that
    matched pairs only are shuffled."""
    match = lambda c: F.when(F.col("matched"), F.col(c)).alias(c)
    if "n" in pairs.columns:  # counted where they were compared
        sizes = pairs.groupBy("id_a", "id_b").agg(F.sum("n").alias("n"))
    else:
        sizes = pairs.select(match("id_a"), match("id_b")).groupBy("id_a", "id_b").agg(F.count(F.lit(1)).alias("n"))
    marked = sizes.join(t.select("id_a", "id_b", F.lit(1).alias("true")), ["id_a", "id_b"], "left")
    return marked.agg(F.coalesce(F.sum("n"), F.lit(0)).alias("n_cand"), F.coalesce(F.sum(F.when(F.col("true").isNotNull(), F.col("n"))), F.lit(0)).alias("n_found"))


def measured(pairs: DataFrame | Iterable[DataFrame], a: DataFrame, b: DataFrame, t: DataFrame, method: str, scheme: str) -> DataFrame:
    """PC, PQ and RR of classified candidates in one pass over them: matched pairs are joined to the truth once.
    Pairs may come in parts, which are counted one after another."""
    if isinstance(pairs, DataFrame):
        counts = counted(pairs, t)
    else:
        parts = [materialize(counted(p, t), "counts", free=True) for p in pairs]
        counts = reduce(DataFrame.unionByName, parts).agg(F.sum("n_cand").alias("n_cand"), F.sum("n_found").alias("n_found"))
    return ratios(counts, a, b, t, method, scheme)


def true_vectors(t: DataFrame, va: DataFrame, vb: DataFrame) -> DataFrame:
    """(id_a, id_b, a0.., b0..) of the true pairs."""
    side = lambda v, x: v.withColumnsRenamed({"id": f"id_{x}"} | {c: f"{x}{c[1:]}" for c in v.columns if c != "id"})
    return t.select("id_a", "id_b").join(side(va, "a"), "id_a").join(side(vb, "b"), "id_b")


def measured_vectors(va: DataFrame, vb: DataFrame, t: DataFrame, plan: SizePlan, block: rulelsh.BlockPlan, rule: rules.Rule, method: str, scheme: str) -> DataFrame:
    """measured() of written vectors. Candidates are only counted, a few tables at a time, and whether a true pair is found is seen on its
    vectors: no pair is shuffled, and the disk holds the index rows of a few tables."""
    wave = max(1, min(16, len(block.tables()) // 3))
    parts = [materialize(p.agg(F.count(F.lit(1)).alias("n_cand")), "counts", free=True) for p in L.waves(va, vb, block, wave)]
    found = true_vectors(t, va, vb).filter(L.is_candidate(block) & rule.to_column(plan)).agg(F.count(F.lit(1)).alias("n_found"))
    counts = reduce(DataFrame.unionByName, parts).agg(F.sum("n_cand").alias("n_cand")).crossJoin(found)
    return materialize(ratios(counts, va, vb, t, method, scheme), "quality", free=True)


def method_measured(method: str, a: DataFrame, b: DataFrame, t: DataFrame, scheme: str, profile: str) -> DataFrame:
    if method == "bloom":
        va, vb = materialize(bloom.embed(a), "vectors"), materialize(bloom.embed(b), "vectors")
        return measured(cells.compared(va, vb, bloom.PLAN, bloom.block_plan(scheme), bloom.RULES[scheme]), va, vb, t, method, scheme)
    if method != "compact":
        return measured(classified(method, a, b, scheme, profile), a, b, t, method, scheme)
    plan = PLANS[profile]
    rule, block = setting(scheme, plan)
    return measured_vectors(materialize(embed(a, plan), "vectors"), materialize(embed(b, plan), "vectors"), t, plan, block, rule, method, scheme)


def ratios(counts: DataFrame, a: DataFrame, b: DataFrame, t: DataFrame, method: str, scheme: str) -> DataFrame:
    """The row of measures of (n_cand, n_found)."""
    one = counts.crossJoin(t.agg(F.count(F.lit(1)).alias("n_true"))).crossJoin(a.agg(F.count(F.lit(1)).alias("n_a"))).crossJoin(b.agg(F.count(F.lit(1)).alias("n_b")))
    ratio = lambda x, y: F.round(F.col(x) / F.nullif(F.col(y), F.lit(0)), 6)
    space = F.nullif(F.col("n_a").cast("decimal(19,0)") * F.col("n_b").cast("decimal(19,0)"), F.lit(0).cast("decimal(38,0)")).cast("double")
    return one.select(F.lit(method).alias("method"), F.lit(scheme).alias("scheme"), "n_true", "n_cand", "n_found", ratio("n_found", "n_true").alias("pc"), ratio("n_found", "n_cand").alias("pq"), F.round(1 - F.col("n_cand").cast("double") / space, 6).alias("rr"))


def rule_quality(spark, d, method: str, rule: rules.Rule, plan: SizePlan, block: rulelsh.BlockPlan, scheme: str = "PH", profile: str = "voter", ops=perturb.OPS) -> DataFrame:
    a, b, t = pair(spark, d, scheme, profile, ops)
    return measured(L.classify(L.candidates(embed(a, plan), embed(b, plan), block), plan, rule), a, b, t, method, scheme)


def by_op(spark, d, scheme="PL", method: str | None = None) -> DataFrame:
    """(id_a, op, hit) of each true pair."""
    if method is None:
        found, t = matches_and_truth(spark, d, scheme)
    else:
        a, b, t = pair(spark, d, scheme)
        found = classified(method, a, b, scheme).filter("matched")
    return t.join(found.select("id_a", "id_b", F.lit(1).alias("f")), ["id_a", "id_b"], "left").select("id_a", F.array_join("ops", ",").alias("op"), F.col("f").isNotNull().cast("int").alias("hit"))


def pc_by_single_operation(spark, d, schemes=perturb.SCHEMES, methods=("compact", "bloom", "minhash-prune")) -> DataFrame:
    """(scheme, op, method, n, pc): record sets whose errors are of one kind only, one set a kind."""
    out, base = None, records(spark, d)
    for scheme in schemes:
        for op in perturb.OPS:
            a, b, t = perturb.make_pair(base, scheme, 1, (op,))
            for method in methods:
                found = classified(method, a, b, scheme).filter("matched").select("id_a", "id_b", F.lit(1).alias("f"))
                one = t.join(found, ["id_a", "id_b"], "left").agg(F.count(F.lit(1)).alias("n"), F.round(F.avg(F.col("f").isNotNull().cast("int")), 6).alias("pc"))
                one = materialize(one.select(F.lit(scheme).alias("scheme"), F.lit(op).alias("op"), F.lit(method).alias("method"), "n", "pc"), "quality")
                out = one if out is None else out.unionByName(one)
    return out


def slices(spark, d) -> DataFrame:
    """by_op() with the language and the label of the record's document."""
    docs = spark.read.parquet(f"{d}/documents.parquet").select("doc_id", "lang")
    labels = spark.read.parquet(f"{d}/labels.parquet").select("doc_id", F.col("quality").cast("int").alias("quality"))
    return by_op(spark, d).withColumn("doc_id", F.floor(F.col("id_a") / N.STRIDE)).join(docs, "doc_id").join(labels, "doc_id", "left")


def runs(spark, d, n: int = 50, seed0: int = 100, scheme: str = "PL") -> DataFrame:
    """(run, n_true, n_cand, n_found, pc, pq, rr) of runs that differ in the records chosen, their errors and the masks."""
    base = records(spark, d)
    rows = []
    for k in range(n):
        a, b, t = perturb.make_pair(base, scheme, 1, seed=seed0 + k)
        block = rulelsh.record_plan(VOTER, seed=seed0 + k)
        one = measured_vectors(materialize(embed(a, VOTER), "vectors"), materialize(embed(b, VOTER), "vectors"), t, VOTER, block, rules.RecordWithin(LIGHT), "compact", scheme)
        with freeing_shuffles(spark):
            one = one.first()
        rows.append((k, *(one[c] for c in ("n_true", "n_cand", "n_found", "pc", "pq", "rr"))))
    return spark.createDataFrame(rows, "run int, n_true long, n_cand long, n_found long, pc double, pq double, rr double")


def repeat(spark, d, n: int = 50, seed0: int = 100, scheme: str = "PL") -> DataFrame:
    """(n, pc, pq, rr: mean and deviation) over runs()."""
    r = runs(spark, d, n, seed0, scheme)
    return r.agg(F.count(F.lit(1)).alias("n"), *(f(c).alias(f"{c}_{name}") for c in ("pc", "pq", "rr") for name, f in (("mean", F.avg), ("sd", F.stddev)))).select(F.lit("compact").alias("method"), F.lit(scheme).alias("scheme"), "*")


def sweep_r(spark, d, grid=(1 / 2, 1 / 3, 1 / 4, 1 / 5, 1 / 10), k: int = 35) -> DataFrame:
    """PC and PQ by the confidence ratio r."""
    out = None
    a, b, t = pair(spark, d, "PL")
    for r in grid:
        plan = make_plan([5.72, 5.72, 19.87, 5.71], r=r)
        one = measured(L.classify(L.candidates(embed(a, plan), embed(b, plan), rulelsh.record_plan(plan, k=k)), plan, rules.RecordWithin(4)), a, b, t, f"r={r:.3f}", "PL").withColumn("width", F.lit(plan.width)).withColumn("tables", F.lit(bitlsh.table_count(bitlsh.table_prob(4, plan.width, k))))
        one = materialize(one, "quality", free=True)
        out = one if out is None else out.unionByName(one)
    return out


GRID_K = (20, 25, 30, 35, 40)


def sweep_k(spark, d, grid=GRID_K, scheme: str = "PL") -> DataFrame:
    """Tables, candidates and PC by the number of sampled bits: a threshold of 4 under the light scheme, 16 and rule E1 under the heavy one,
    whose 42 to 782 tables make too many index rows to be joined: their candidates are compared in cells."""
    out, plan = None, VOTER
    rule, theta = (rules.RecordWithin(LIGHT), LIGHT) if scheme == "PL" else (rules.E1, HEAVY)
    a, b, t = pair(spark, d, scheme)
    va, vb = materialize(embed(a, plan), "vectors"), materialize(embed(b, plan), "vectors")
    for k in grid:
        block = rulelsh.record_plan(plan, k=k, theta=theta)
        if scheme == "PL":
            pairs = L.classify(L.candidates(va, vb, block), plan, rule)
        else:
            pairs = cells.compared(va, vb, plan, block, rule)
        one = measured(pairs, a, b, t, f"k={k}", scheme).withColumn("tables", F.lit(len(block.tables())))
        one = materialize(one, "quality", free=True)
        out = one if out is None else out.unionByName(one)
    return out


def time_k(spark, d, grid=GRID_K, scheme: str = "PL") -> DataFrame:
    """(scheme, k, tables, build_s, match_s): seconds to build A's index and to probe it and match, by the number of sampled bits."""
    plan, rows = VOTER, []
    rule, theta = (rules.RecordWithin(LIGHT), LIGHT) if scheme == "PL" else (rules.E1, HEAVY)
    va, vb, _ = vectors(spark, d, scheme)
    M.timed(L.block_keys(va, rulelsh.record_plan(plan).tables()))  # code is compiled before the first figure
    for k in grid:
        block = rulelsh.record_plan(plan, k=k, theta=theta)
        build = M.timed(L.build_index(va, block.tables()))
        rows.append((scheme, k, len(block.tables()), build, M.timed(L.classify(L.candidates(va, vb, block), plan, rule).filter("matched"))))
    return spark.createDataFrame(rows, "scheme string, k int, tables int, build_s double, match_s double")


def embeddings(a: DataFrame, b: DataFrame, profile: str = "voter") -> dict[str, list[DataFrame]]:
    """What each method turns the records of both sets into."""
    return {
        "compact": [embed(x, PLANS[profile]) for x in (a, b)],
        "bloom": [bloom.embed(x) for x in (a, b)],
        "minhash": [minhash.record_set(x) for x in (a, b)],
    }


def time_embedding(spark, d, profile: str = "voter") -> DataFrame:
    """(method, records, seconds) to turn both sets into what each method compares."""
    a, b, _ = pair(spark, d, "PL", profile)
    n = a.count() + b.count()
    rows = [(m, n, sum(M.timed(x) for x in frames)) for m, frames in embeddings(a, b, profile).items()]
    began = time.perf_counter()
    seconds = sum(M.timed(x) for x in pivot.embed(a, b))
    rows.append(("pivot-euclid", n, max(seconds, time.perf_counter() - began)))
    return spark.createDataFrame(rows, "method string, records long, seconds double")


def time_methods(spark, d, scheme: str = "PL", profile: str = "voter", methods=("compact", "bloom", "minhash-prune", "pivot-euclid")) -> DataFrame:
    """(method, scheme, matched, seconds) from the records to the matched pairs."""
    a, b, _ = pair(spark, d, scheme, profile)
    rows = []
    for method in methods:
        began = time.perf_counter()
        n = classified(method, a, b, scheme, profile).filter("matched").count()
        rows.append((method, scheme, n, time.perf_counter() - began))
    return spark.createDataFrame(rows, "method string, scheme string, matched long, seconds double")
