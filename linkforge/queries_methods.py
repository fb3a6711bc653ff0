"""Queries of the methods side by side: quality of each by scheme and record set, sweeps, repeated runs, times."""

from __future__ import annotations

import pandas as pd
from pyspark.sql import Window
from pyspark.sql import functions as F
from pyspark.sql import types as T

from linkforge import experiments as X
from linkforge import oracle as O
from linkforge.baselines import bloom, minhash, pivot, sparse
from linkforge.functions import normalize as N
from linkforge.functions import qgram as G
from linkforge.functions.normalize import FIELDS
from linkforge.operators import compact as C
from linkforge.operators import linkage as L
from linkforge.operators import metrics as M
from linkforge.operators import perturb
from linkforge.plans import bitlsh as B
from linkforge.plans import rulelsh as R
from linkforge.plans import rules
from linkforge.plans import sizing as S
from linkforge.plans.tuning import choose_k
from linkforge.queries import _CAND, _MATCH, RECORD, VOTER, quality_sql, query, records, table
from linkforge.queries_more import _BLOOM_JOINED, _NB, _minhash_sql

_DIST = O.distance(VOTER)


def union_sql(parts: list[str]) -> str:
    return " union all ".join(f"select * from ({p})" for p in parts)


def _paired(scheme: str, profile: str, ops=("sub", "ins", "del")) -> list[str]:
    return [O.words_cte(), O.records_cte(profile), O.distinct_cte(), O.pair_ctes(scheme, ops)]


def _compact_ctes(scheme: str, profile: str, ops=("sub", "ins", "del")) -> list[str]:
    plan = S.PLANS[profile]
    rule, block = X.setting(scheme, plan)
    return [*O.pair_setup(plan, scheme, profile, ops), O.candidates_cte(block), f"found as (select id_a, id_b from cand where {O.rule_sql(rule, plan)})"]


def _bloom_ctes(scheme: str, profile: str, ops=("sub", "ins", "del")) -> list[str]:
    """Keys as one string a table, pairs as ids, and their vectors joined back: DuckDB needs no 68 columns a pair."""
    masks = bloom.block_plan(scheme).tables()
    key = "concat_ws(',', " + ", ".join(f"v{w} & m{w}" for w in range(_NB)) + ")"
    keys = lambda name, v: f"{name} as materialized (select l, id, md5({key}) as key from {v}, {O.masks_values(masks)} m)"
    both = ", ".join(f"x.v{w} as a{w}, y.v{w} as b{w}" for w in range(_NB))
    return [*_paired(scheme, profile, ops), O.pack_cte(_BLOOM_JOINED, _NB, "a", "va"), O.pack_cte(_BLOOM_JOINED, _NB, "b", "vb"), keys("ka", "va"), keys("kb", "vb"),
            "cand as materialized (select distinct x.id as id_a, y.id as id_b from ka x join kb y using (l, key))",
            f"found as (select id_a, id_b from (select id_a, id_b, {both} from cand join va x on x.id = id_a join vb y on y.id = id_b) where {O.rule_sql(bloom.RULES[scheme], bloom.PLAN)})"]


_SET = "list_distinct(list_transform(" + " || ".join(O.gram_list(f) for f in FIELDS) + f", lambda x: x - ({minhash.LOWEST})))"
_SW = range(minhash.SET_WORDS)


def _near(theta: float) -> str:
    """Jaccard distance of the sets of x and y, whose bits are v0.., at most theta."""
    both, either = (" + ".join(f"bit_count(x.v{w} {op} y.v{w})::int" for w in _SW) for op in "&|")
    return f"(1 - ({both}) / ({either}) <= {theta})"


def _minhash_setup(scheme: str, profile: str, where: str = "true") -> list[str]:
    """Signatures sa and sb, and the sets as bits in va and vb."""
    n = minhash.TABLES[scheme]
    sig = lambda name, v: f"{name} as materialized (select id, l, key from {_minhash_sql(n, v)} where {where})"
    return [*_paired(scheme, profile), sig("sa", "a"), sig("sb", "b"), O.pack_cte(_SET, minhash.SET_WORDS, "a", "va"), O.pack_cte(_SET, minhash.SET_WORDS, "b", "vb")]


def _minhash_ctes(scheme: str, profile: str, probe: int | None = None) -> list[str]:
    low = "true" if probe is None else f"list_max(string_split(key, ',')::bigint[]) <= {S.P * probe // minhash.UNIVERSE}"
    return [*_minhash_setup(scheme, profile, low), "cand as materialized (select distinct x.id as id_a, y.id as id_b from sa x join sb y using (l, key))",
            f"found as (select id_a, id_b from cand join va x on x.id = id_a join vb y on y.id = id_b where {_near(minhash.THETA[scheme])})"]


def _prune_ctes(scheme: str, profile: str) -> list[str]:
    """Tables one by one; the records of a table's matches are in no later one."""
    n = minhash.TABLES[scheme]
    out, left, right = _minhash_setup(scheme, profile), "sa", "sb"
    for k in range(n):
        met = f"select s.id as id_a, t.id as id_b from {left} s join {right} t using (l, key) where l = {k}"
        out.append(f"c{k} as materialized (select id_a, id_b, {_near(minhash.THETA[scheme])} as near from ({met}) join va x on x.id = id_a join vb y on y.id = id_b)")
        if k + 1 < n:
            out += [f"{s}{k} as materialized (select * from {before} where l > {k} and id not in (select {i} from c{k} where near))" for s, before, i in (("sa", left, "id_a"), ("sb", right, "id_b"))]
            left, right = f"sa{k}", f"sb{k}"
    every = " union all ".join(f"select id_a, id_b, near from c{k}" for k in range(n))
    return [*out, f"cand as materialized (select id_a, id_b, bool_or(near) as near from ({every}) group by all)", "found as (select id_a, id_b from cand where near)"]


_CTES = {"compact": _compact_ctes, "bloom": _bloom_ctes, "minhash": _minhash_ctes}


def method_sql(method: str, scheme: str, profile: str) -> str:
    return O.with_(*_CTES[method](scheme, profile)) + quality_sql(method, scheme)


for _profile in ("voter", "bib"):
    for _scheme in ("PL", "PH"):
        for _method in X.METHODS:
            if (_method, _scheme, _profile) == ("compact", "PL", "voter"):
                continue  # quality_measures
            _sql = method_sql(_method, _scheme, _profile) if _method in _CTES else O.with_(*_prune_ctes(_scheme, _profile)) + quality_sql(_method, _scheme) if _method == "minhash-prune" and _scheme == "PL" else None
            query(_sql, f"quality_{_method.replace('-', '_')}_{_scheme.lower()}_{_profile}")(lambda spark, d, m=_method, s=_scheme, p=_profile: X.method_quality(spark, d, m, s, p))

query(O.with_(*_minhash_ctes("PL", "voter", X.MAX_PROBE)) + quality_sql("minhash-truncated", "PL"), "quality_minhash_truncated")(lambda spark, d: X.method_quality(spark, d, "minhash-truncated"))


@query(None, "compare_voter")
def compare_voter(spark, d):
    return X.compare(spark, d, "voter")


@query(None, "compare_bib")
def compare_bib(spark, d):
    return X.compare(spark, d, "bib")


@query(union_sql([f"select method, pc, rr from ({method_sql(m, 'PL', 'voter')})" for m in ("compact", "bloom", "minhash")]))
def reduction_frontier(spark, d):
    """PC beside RR, by method, under the light scheme."""
    return X.compare(spark, d, "voter", ("compact", "bloom", "minhash"), ("PL",)).select("method", "pc", "rr")


_BLOOM_PL = O.with_(*_bloom_ctes("PL", "voter"))


@query(_BLOOM_PL + "select id_a, id_b from found")
def bloom_pairs(spark, d):
    a, b, _ = X.pair(spark, d)
    return X.classified("bloom", a, b).filter("matched").select("id_a", "id_b")


@query(O.with_(*_minhash_ctes("PL", "voter")) + "select id_a, id_b from found")
def minhash_pairs(spark, d):
    a, b, _ = X.pair(spark, d)
    return X.classified("minhash", a, b).filter("matched").select("id_a", "id_b")


@query(O.with_(*_prune_ctes("PL", "voter")) + "select id_a, id_b from found")
def minhash_prune_pairs(spark, d):
    a, b, _ = X.pair(spark, d)
    return X.classified("minhash-prune", a, b).filter("matched").select("id_a", "id_b")


@query()
def pivot_pairs(spark, d):
    a, b, _ = X.pair(spark, d)
    return X.classified("pivot-euclid", a, b).filter("matched").select("id_a", "id_b")


@query()
def pivot_coordinates(spark, d):
    """The points of all fields of A, 20 axes each."""
    a, b, _ = X.pair(spark, d)
    return pivot.embed(a, b)[0].select("id", *(F.transform(f"x{i}", lambda x: F.round(x, 6)).alias(f"x{i}") for i in range(len(FIELDS))))


def _euclid_sql(dim: int, tables: int) -> str:
    vectors, shifts = pivot.directions(dim, pivot.K, tables)
    one = lambda n: "[" + ", ".join(f"floor((list_dot_product(x, [{', '.join(map(repr, vectors[n * pivot.K + k]))}]::double[]) + {shifts[n * pivot.K + k]!r}) / {pivot.WIDTH!r})::int" for k in range(pivot.K)) + "]"
    return union_sql([f"select {n} as l, count(distinct key)::bigint as buckets, count(*)::bigint as n from (select {one(n)} as key from (select embedding::double[] as x from embeddings))" for n in range(tables)])


@query(_euclid_sql(64, pivot.TABLES["PL"]))
def euclid_buckets(spark, d):
    e = table(spark, d, "embeddings").select(F.col("vec_id").alias("id"), F.col("embedding").cast("array<double>").alias("x"))
    return pivot.euclid_keys(e, "x", 64).groupBy("l").agg(F.count_distinct("key").alias("buckets"), F.count(F.lit(1)).alias("n"))


@query()
def euclid_pairs(spark, d):
    """Pairs of embeddings that share a bucket, verified at a distance of 1.2 in groups."""
    e = table(spark, d, "embeddings").select(F.col("vec_id").alias("id"), F.col("embedding").cast("array<double>").alias("x"))
    return pivot.near_pairs(e, "x", 64, 1.2)


@query()
def sparse_quality(spark, d):
    return X.method_quality(spark, d, "sparse")


# operations ------------------------------------------------------------------------------------------------------


def _op_sql(scheme: str, op: str, method: str) -> str:
    return O.with_(*_CTES[method](scheme, "voter", (op,))) + f"select '{scheme}' as scheme, '{op}' as op, '{method}' as method, count(*)::bigint as n, round(avg((f.id_a is not null)::int), 6) as pc from truth t left join found f on t.id_a = f.id_a and t.id_b = f.id_b"


for _scheme in ("PL", "PH"):
    query(union_sql([_op_sql(_scheme, o, m) for o in ("sub", "ins", "del") for m in ("compact", "bloom")]), f"pc_by_operation_{_scheme.lower()}")(lambda spark, d, s=_scheme: X.pc_by_single_operation(spark, d, (s,), ("compact", "bloom")))


# sweeps, repeated runs, times ------------------------------------------------------------------------------------


def _sweep_sql(plan: S.SizePlan, block: R.BlockPlan, rule: rules.Rule, name: str, scheme: str, more: str) -> str:
    return f"select *, {more} from ({O.with_(*O.pair_setup(plan, scheme), O.candidates_cte(block))}, found as (select id_a, id_b from cand where {O.rule_sql(rule, plan)}) {quality_sql(name, scheme)})"


def _r_sql() -> str:
    out = []
    for r in (1 / 2, 1 / 3, 1 / 4, 1 / 5, 1 / 10):
        plan = S.make_plan([5.72, 5.72, 19.87, 5.71], r=r)
        out.append(_sweep_sql(plan, R.record_plan(plan, k=35), rules.RecordWithin(4), f"r={r:.3f}", "PL", f"{plan.width} as width, {B.table_count(B.table_prob(4, plan.width, 35))} as tables"))
    return union_sql(out)


def _k_sql(scheme: str, grid=X.GRID_K) -> str:
    rule, theta = (rules.RecordWithin(X.LIGHT), X.LIGHT) if scheme == "PL" else (rules.E1, X.HEAVY)
    blocks = [(k, R.record_plan(VOTER, k=k, theta=theta)) for k in grid]
    return union_sql([_sweep_sql(VOTER, b, rule, f"k={k}", scheme, f"{len(b.tables())} as tables") for k, b in blocks])


@query(_r_sql())
def confidence_sweep(spark, d):
    return X.sweep_r(spark, d)


@query(_k_sql("PL"))
def k_sweep(spark, d):
    return X.sweep_k(spark, d)


@query()
def k_sweep_heavy(spark, d):
    """40 to 704 tables: too many for DuckDB's joins in one statement; its K of 20 is k_sweep_heavy_20."""
    return X.sweep_k(spark, d, scheme="PH")


query(_k_sql("PH", (20,)), "k_sweep_heavy_20")(lambda spark, d: X.sweep_k(spark, d, (20,), "PH"))


@query(f"select tables, n_cand, pc, n_cand - lag(n_cand) over (order by tables) as change from ({_k_sql('PL')})")
def sweep_delta(spark, d):
    s = X.sweep_k(spark, d).select("tables", "n_cand", "pc")
    return s.select("*", (F.col("n_cand") - F.lag("n_cand").over(Window.orderBy("tables"))).alias("change"))


def _run_sql(seed: int) -> str:
    block = R.record_plan(VOTER, seed=seed)
    ctes = [O.words_cte(), O.records_cte(), O.distinct_cte(), O.pair_ctes("PL", seed=seed), O.vectors_cte(VOTER, "a", "va"), O.vectors_cte(VOTER, "b", "vb"), O.candidates_cte(block)]
    return O.with_(*ctes) + f", found as (select id_a, id_b from cand where {O.rule_sql(rules.RecordWithin(4), VOTER)})" + quality_sql("compact", "PL")


@query(union_sql([f"select {k} as run, n_true, n_cand, n_found, pc, pq, rr from ({_run_sql(100 + k)})" for k in range(3)]))
def quality_runs(spark, d):
    """The first three of the runs that quality_repeated averages."""
    return X.runs(spark, d, 3)


@query()
def quality_repeated(spark, d):
    return X.repeat(spark, d)


query(None, "embedding_times")(X.time_embedding)
query(None, "k_times")(X.time_k)
query(None, "k_times_heavy")(lambda spark, d: X.time_k(spark, d, scheme="PH"))
query(None, "method_times")(X.time_methods)
query(None, "method_times_heavy")(lambda spark, d: X.time_methods(spark, d, "PH"))


@query(f"select parity, round(-sum(p * log2(p)), 6) as entropy from (select parity, n / sum(n) over (partition by parity) as p from (select parity, {_DIST} as u, count(*) as n from ({_CAND} select *, id_a % 2 as parity from cand) group by all)) group by parity")
def distance_entropy(spark, d):
    """A pandas aggregate: the entropy of the candidates' distances, by A-side parity, of the counts of pairs at each distance."""

    @F.pandas_udf(T.DoubleType())
    def entropy(n: pd.Series) -> float:
        import numpy as np

        p = (n / n.sum()).to_numpy()
        return float(-(p * np.log2(p)).sum())

    p = L.candidates(*X.vectors(spark, d)[:2], RECORD)
    counts = p.groupBy((F.col("id_a") % 2).alias("parity"), rules.distance(VOTER).alias("u")).agg(F.count(F.lit(1)).alias("n"))
    return counts.groupBy("parity").agg(F.round(entropy("n"), 6).alias("entropy"))


_DRAWN = "{0} as materialized (select * from {1}, n where (id % 1000003 * 7368793 + 104729) % 1000003 < floor(least(1.0, 400.0 / {2}) * 1000003))"
_GRID = ", ".join(f"({k}, {B.table_count(B.table_prob(4, VOTER.width, k))})" for k in X.GRID_K)


@query(O.with_(*O.pair_setup(VOTER), "n as materialized (select (select count(*) from va) as na, (select count(*) from vb) as nb)", _DRAWN.format("sa", "va", "na"), _DRAWN.format("sb", "vb", "nb"), f"h as (select {_DIST} as u, count(*) as n from (select x.v0 as a0, x.v1 as a1, y.v0 as b0, y.v1 as b1 from sa x, sb y) group by 1)", f"p as (select k, tables, na, nb, na * nb / (select sum(n) from h) * (select sum(n * tables * pow(1 - u / {VOTER.width}, k)) from h) as pairs from (values {_GRID}) as g(k, tables), n)") + "select k, tables, ((na + nb) * tables)::bigint as rows, round(pairs, 3) as pairs, round((na + nb) * tables + 0.2 * pairs, 3) as cost from p")
def k_choice(spark, d):
    """Cost of each K: rows of the index and pairs expected from a histogram of sampled pairs' distances."""
    va, vb, _ = X.vectors(spark, d)
    return choose_k(va, vb, VOTER, theta=4)


_SAMPLE = "(id % 1000003 * 7368789 + 104729) % 1000003 < 100000"


@query(O.with_(O.words_cte(), O.records_cte()) + "select attr, b from (select unnest([0, 1, 2, 3]) as attr, unnest([m0, m1, m2, m3]) as b from (select " + ", ".join(f"round(avg(len({O.gram_list(f)})), 6) as m{i}" for i, f in enumerate(FIELDS)) + f" from rec where {_SAMPLE}))")
def estimated_gram_means(spark, d):
    return S.estimate_gram_means(records(spark, d), 0.1)


@query(O.with_(*_paired("PH", "voter")) + "select ops, (count(*) // 4)::bigint as n, (sum(case o when 'sub' then 4 else 3 end) // (count(*) // 4))::bigint as theta from (select ops, unnest(string_split(ops, ',')) as o from made) group by ops")
def threshold_transfer(spark, d):
    """The vector distance that the edits of each record cannot exceed, by the kinds of its four edits."""
    ops = X.made(spark, d, "PH").groupBy("ops").agg(F.count(F.lit(1)).alias("n"))
    times = lambda kind: F.size(F.filter(F.split("ops", ","), lambda o: o == kind))
    return ops.select("ops", "n", G.threshold_for({o: times(o) for o in perturb.OPS}).cast("long").alias("theta"))


# clusters --------------------------------------------------------------------------------------------------------

_SELF = O.with_(O.words_cte(), O.records_cte(), O.distinct_cte(), O.vectors_cte(VOTER, "dist", "va"), "vb as (select * from va)", O.candidates_cte(RECORD), f"e as materialized (select id_a as a, id_b as b from cand where id_a <> id_b and {O.rule_sql(rules.RecordWithin(4), VOTER)})", "r as (select id as a, id as b from dist union select r.a, e.b from r join e on r.b = e.a)", recursive=True)


@query(_SELF + "select a as id, min(b) as cluster from r group by a")
def dedupe_clusters(spark, d):
    return L.dedupe(X.records(spark, d), VOTER, RECORD, rules.RecordWithin(4))


def _assignment_sql() -> str:
    """Rounds of mutual best pairs, ties by id: more rounds than such chains are long on these tables would change nothing."""
    out = [_CAND + _MATCH.lstrip() + ", p0 as materialized (select id_a, id_b, d0 + d1 + d2 + d3 as dist from found)"]
    for k in range(6):
        out.append(f"t{k} as materialized (select id_a, id_b, dist from (select *, row_number() over (partition by id_a order by dist, id_a, id_b) as ra, row_number() over (partition by id_b order by dist, id_a, id_b) as rb from p{k}) where ra = 1 and rb = 1)")
        out.append(f"p{k + 1} as materialized (select * from p{k} where id_a not in (select id_a from t{k}) and id_b not in (select id_b from t{k}))")
    return ",\n".join(out) + " " + " union all ".join(f"select id_a, id_b, dist from t{k}" for k in range(6))


@query(_assignment_sql())
def one_to_one(spark, d):
    return L.one_to_one(X.record_matches(spark, d), tie="id")
