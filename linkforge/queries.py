"""A query per method, variant, baseline, measure and workload, each with DuckDB SQL of the same result where SQL can express it."""

from __future__ import annotations

from collections.abc import Callable

from pyspark.sql import DataFrame, SparkSession
from pyspark.sql import functions as F

from linkforge import experiments as X
from linkforge import oracle as O
from linkforge.baselines import bloom, minhash, pivot, sparse
from linkforge.functions import normalize as N
from linkforge.functions import qgram as G
from linkforge.functions.normalize import FIELDS
from linkforge.operators import compact as C
from linkforge.operators import exact, metrics as M, perturb
from linkforge.operators import linkage as L
from linkforge.plans import bitlsh as B
from linkforge.plans import rulelsh as R
from linkforge.plans import rules
from linkforge.plans import sizing as S

Query = Callable[[SparkSession, str], DataFrame]
QUERIES: dict[str, Query] = {}
ORACLES: dict[str, str] = {}

VOTER, BIB = S.VOTER, S.BIB
RECORD = R.record_plan(VOTER)
GRAM_FIELDS = ", ".join(f"len({O.gram_list(f)}) as {f}" for f in FIELDS)


def query(sql: str | None = None, name: str | None = None) -> Callable[[Query], Query]:
    def register(f: Query) -> Query:
        QUERIES[name or f.__name__] = f
        if sql:
            ORACLES[name or f.__name__] = sql
        return f

    return register


def docs(spark: SparkSession, d: str) -> DataFrame:
    return spark.read.parquet(f"{d}/documents.parquet")


def table(spark: SparkSession, d: str, name: str) -> DataFrame:
    return spark.read.parquet(f"{d}/{name}.parquet")


def records(spark, d, profile="voter") -> DataFrame:
    return N.shingle(docs(spark, d), profile)


def joined(col) -> F.Column:
    return F.array_join(F.array_sort(col), ",")


REC = O.with_(O.words_cte(), O.records_cte())
DIST = O.with_(O.words_cte(), O.records_cte(), O.distinct_cte())


# record sets -----------------------------------------------------------------------------------------------------


@query("select doc_id, lang, source, n_chars from documents")
def scan_documents(spark, d):
    return docs(spark, d).select("doc_id", "lang", "source", "n_chars")


@query("select doc_id, upper(trim(regexp_replace(text, '[^A-Za-z]+', ' ', 'g'))) as cleaned from documents")
def clean_text(spark, d):
    return docs(spark, d).select("doc_id", N.clean("text").alias("cleaned"))


@query(REC + "select id, f0, f1, f2, f3, doc_id from rec")
def shingle_records(spark, d):
    return records(spark, d)


@query(O.with_(O.words_cte(), O.records_cte("bib")) + "select id, f0, f1, f2, f3, doc_id from rec")
def shingle_records_long(spark, d):
    return records(spark, d, "bib")


@query(DIST + "select id, f0, f1, f2, f3 from dist")
def distinct_records(spark, d):
    return N.distinct_records(records(spark, d))


@query("select page_id, url, regexp_extract(html, '<title>(.*?)</title>', 1) as title from pages")
def page_title_records(spark, d):
    return N.page_titles(table(spark, d, "pages"))


@query(REC + "select id, f0, f1, f2, f3, doc_id from rec where " + " and ".join(f"length({f}) between 2 and 200 and regexp_full_match({f}, '[A-Z_]+')" for f in FIELDS[:3]))
def valid_records(spark, d):
    return N.valid_records(records(spark, d))


# grams -----------------------------------------------------------------------------------------------------------

_first2 = "substr(f0, 1, 2)"


@query(REC + f"select id, ((strpos('{N.ALPHABETS['AZ']}', substr(f0, 1, 1)) - 1) * 26 + strpos('{N.ALPHABETS['AZ']}', substr(f0, 2, 1)) - 1)::bigint as ind from rec")
def gram_index(spark, d):
    return records(spark, d).select("id", G.gram_index(F.substring("f0", 1, 2)).alias("ind"))


@query(REC + "select id, substr(f0, 1, 2) as gram, substr(f0, 1, 3) as gram3 from rec")
def gram_index_inverse(spark, d):
    return records(spark, d).select("id", G.index_gram(G.gram_index(F.substring("f0", 1, 2))).alias("gram"), G.index_gram(G.gram_index(F.substring("f0", 1, 3), 3), 3).alias("gram3"))


def _gram_sets(spark, d, pad):
    return records(spark, d).select("id", F.posexplode(F.array(*(joined(G.gram_set(f, 2, "AZ_", pad)) for f in FIELDS))).alias("attr", "grams"))


def _gram_sets_sql(pad):
    return REC + " union all ".join(f"select id, {i} as attr, array_to_string(list_sort({O.gram_list(f, pad=pad)}), ',') as grams from rec" for i, f in enumerate(FIELDS))


query(_gram_sets_sql(False), "gram_sets")(lambda spark, d: _gram_sets(spark, d, False))
query(_gram_sets_sql(True), "gram_sets_padded")(lambda spark, d: _gram_sets(spark, d, True))


@query(REC + f"select id, (len(g0) + len(g1) - 2 * len(list_intersect(g0, g1)))::bigint as distance from (select id, {O.gram_list('f0')} as g0, {O.gram_list('f1')} as g1 from rec)")
def sparse_distances(spark, d):
    return records(spark, d).select("id", G.sparse_distance(G.gram_set("f0", 2, "AZ_"), G.gram_set("f1", 2, "AZ_")).cast("long").alias("distance"))


@query(REC + "select id, len(g)::bigint as n, list_sum(g)::bigint as total from (select id, " + " || ".join(f"list_transform({O.gram_list(f)}, lambda x: x + {k * 729})" for k, f in enumerate(FIELDS)) + " as g from rec)")
def sparse_record_vectors(spark, d):
    g = records(spark, d).select("id", G.record_grams([G.gram_set(f, 2, "AZ_") for f in FIELDS]).alias("g"))
    return g.select("id", F.size("g").cast("long").alias("n"), F.aggregate("g", F.lit(0).cast("long"), lambda s, x: s + x).alias("total"))


@query(REC + f"select id, case when len(list_distinct(g0 || g1)) = 0 then 0.0 else round(1 - len(list_intersect(g0, g1)) / len(list_distinct(g0 || g1)), 6) end as jaccard from (select id, {O.gram_list('f0')} as g0, {O.gram_list('f1')} as g1 from rec)")
def jaccard_distances(spark, d):
    return records(spark, d).select("id", F.round(G.jaccard_distance(G.gram_set("f0", 2, "AZ_"), G.gram_set("f1", 2, "AZ_")), 6).alias("jaccard"))


def _edits(spark, d, scheme="PL"):
    a, _, truth = X.pair(spark, d, scheme)
    made = perturb.perturbed(a, scheme)
    old = a.select(F.col("id").alias("id_a"), *(F.col(f).alias(f"o{i}") for i, f in enumerate(FIELDS)))
    return made.join(old, "id_a")


_EDIT_SQL = O.with_(O.words_cte(), O.records_cte(), O.distinct_cte(), O.pair_ctes("PL")) + f"""
, ed as (select m.ops as op, levenshtein(o.s, m.s)::bigint as edits, (len(o.g) + len(m.g) - 2 * len(list_intersect(o.g, m.g)))::bigint as moved from
 (select id_a, ops, attrs, s, {O.gram_list('s')} as g from (select id_a, ops, attrs, case attrs::int when 0 then f0 when 1 then f1 when 2 then f2 else f3 end as s from made)) m join
 (select id, attr, s, {O.gram_list('s')} as g from (select id, unnest([0, 1, 2, 3]) as attr, unnest([f0, f1, f2, f3]) as s from a)) o on o.id = m.id_a and o.attr = m.attrs::int)
"""


def _edited(spark, d):
    e = _edits(spark, d)
    pick = lambda cols: F.get(F.array(*cols), F.get("attrs", F.lit(0)))
    s = e.select(F.get("ops", F.lit(0)).alias("op"), pick(list(FIELDS)).alias("s"), pick([f"o{i}" for i in range(4)]).alias("o"))
    return s.select("op", F.levenshtein("o", "s").cast("long").alias("edits"), G.sparse_distance(G.gram_set("o", 2, "AZ_"), G.gram_set("s", 2, "AZ_")).cast("long").alias("moved"))


@query(_EDIT_SQL + "select op, count(*)::bigint as n, max(moved)::bigint as largest, case op when 'sub' then 4 else 3 end::bigint as bound, bool_and(moved <= edits * case op when 'sub' then 4 else 3 end or edits = 0) as holds from ed group by op")
def error_distance_bounds(spark, d):
    bound = F.when(F.col("op") == "sub", G.alpha("sub")).otherwise(G.alpha("ins")).cast("long")
    return _edited(spark, d).groupBy("op").agg(F.count(F.lit(1)).alias("n"), F.max("moved").alias("largest"), F.max(bound).alias("bound"), F.bool_and((F.col("moved") <= F.col("edits") * bound) | (F.col("edits") == 0)).alias("holds"))


@query(_EDIT_SQL + "select op, round(max(moved / edits), 6) as largest, round(avg(moved / edits), 6) as mean from ed where edits > 0 group by op")
def distortion(spark, d):
    ratio = F.col("moved") / F.col("edits")
    return _edited(spark, d).filter("edits > 0").groupBy("op").agg(F.round(F.max(ratio), 6).alias("largest"), F.round(F.avg(ratio), 6).alias("mean"))


_WORKED_SQL = _EDIT_SQL[: _EDIT_SQL.index("\n, ed as (")] + f"""
select id_a, o.s as s1, m.s as s2, ops as op, (len(o.g) + len(m.g) - 2 * len(list_intersect(o.g, m.g)))::bigint as hamming, case when len(list_distinct(o.g || m.g)) = 0 then 0.0 else round(1 - len(list_intersect(o.g, m.g)) / len(list_distinct(o.g || m.g)), 3) end as jaccard, array_to_string(list_sort(o.g), ',') as grams from
 (select id_a, ops, attrs, s, {O.gram_list('s')} as g from (select id_a, ops, attrs, case attrs::int when 0 then f0 when 1 then f1 when 2 then f2 else f3 end as s from made)) m join
 (select id, attr, s, {O.gram_list('s')} as g from (select id, unnest([0, 1, 2, 3]) as attr, unnest([f0, f1, f2, f3]) as s from a)) o on o.id = m.id_a and o.attr = m.attrs::int"""


@query(_WORKED_SQL)
def worked_examples(spark, d):
    """Every edited field beside what it was: its grams, and both distances."""
    e = _edits(spark, d)
    pick = lambda cols: F.get(F.array(*cols), F.get("attrs", F.lit(0)))
    s = e.select("id_a", pick([f"o{i}" for i in range(4)]).alias("s1"), pick(list(FIELDS)).alias("s2"), F.get("ops", F.lit(0)).alias("op"))
    x = s.select("*", G.gram_set("s1", 2, "AZ_").alias("a"), G.gram_set("s2", 2, "AZ_").alias("b"))
    return x.select("id_a", "s1", "s2", "op", G.sparse_distance(F.col("a"), F.col("b")).cast("long").alias("hamming"), F.round(G.jaccard_distance(F.col("a"), F.col("b")), 3).alias("jaccard"), joined("a").alias("grams"))


# sizes -----------------------------------------------------------------------------------------------------------

_MEANS_SQL = f"means as (select unnest([0, 1, 2, 3]) as attr, unnest([m0, m1, m2, m3]) as b from (select {', '.join(f'round(avg(len({O.gram_list(f)})), 6) as m{i}' for i, f in enumerate(FIELDS))} from rec))"


@query(REC + f", {_MEANS_SQL} select attr, b from means")
def gram_means(spark, d):
    return S.gram_means(records(spark, d))


@query(REC + f", {_MEANS_SQL} select attr, b, ceil((b - 1) / (1 - exp(-1.0 / 3)) - 1e-9)::bigint as m, round(b - m2 * (1 - pow(1 - 1 / m2, b)), 4) as expected_collisions from (select *, ceil((b - 1) / (1 - exp(-1.0 / 3)) - 1e-9) as m2 from means)")
def size_plan(spark, d):
    m = F.ceil((F.col("b") - 1) / (1 - F.exp(F.lit(-1.0 / 3))) - 1e-9)
    return S.gram_means(records(spark, d)).select("attr", "b", m.cast("long").alias("m"), F.round(F.col("b") - m * (1 - F.pow(1 - 1 / m, F.col("b"))), 4).alias("expected_collisions"))


def _means_of(name: str, rec: str, alphabet: str) -> str:
    sizes = ", ".join(f"round(avg(len({O.gram_list(f, alphabet)})), 6) as m{i}" for i, f in enumerate(FIELDS))
    return f"{name} as (select unnest([0, 1, 2, 3]) as attr, unnest([m0, m1, m2, m3]) as b from (select {sizes} from {rec}))"


#: Mean gram counts of both profiles' records (profile, attr, b), their sizes, and a row a profile.
_BOTH = O.with_(
    O.words_cte(), O.records_cte(), O.records_cte("bib", "recb"), _means_of("mv", "rec", "AZ_"), _means_of("mb", "recb", "AZ_09"),
    "pub as (select 'voter' as profile, attr, b from mv union all select 'bib', attr, b from mb)", "sized as (select *, ceil((b - 1) / (1 - exp(-1.0 / 3)) - 1e-9) as m from pub)",
    "w as (select profile, sum(m)::bigint as width, " + ", ".join(f"max(m) filter (attr = {i}) as m{i}" for i in range(4)) + " from sized group by profile)",
)
_ALPHABET = {"voter": "AZ_", "bib": "AZ_09"}


def _both_means(spark, d) -> DataFrame:
    """(profile, attr, b) of the records of both profiles."""
    one = lambda p: S.gram_means(records(spark, d, p), alphabet=_ALPHABET[p]).select(F.lit(p).alias("profile"), "attr", "b")
    return one("voter").unionByName(one("bib"))


def _measured_means(spark, d) -> dict[str, list[float]]:
    """The means of both profiles' four fields, on the driver: eight rows."""
    rows = sorted(map(tuple, _both_means(spark, d).collect()))
    return {p: [b for q, _, b in rows if q == p] for p in ("voter", "bib")}


def _measured_plans(spark, d) -> dict[str, S.SizePlan]:
    ks = {"voter": (5, 5, 10, 5), "bib": (5, 5, 12, 5)}
    return {p: S.make_plan(b, ks[p], alphabet=_ALPHABET[p]) for p, b in _measured_means(spark, d).items()}


@query(_BOTH + "select profile, attr, b, m::bigint as m, (select min(k) from range(1, 8000) t(k) where b - k * (1 - pow(1 - 1 / k, b)) <= 1)::bigint as exact_m from sized")
def exact_size_plan(spark, d):
    return spark.createDataFrame([(p, i, b, S.optimal_size(b), S.exact_size(b)) for p, means in _measured_means(spark, d).items() for i, b in enumerate(means)], "profile string, attr int, b double, m long, exact_m long")


@query(_BOTH + "select profile, width as compact_bits, (4 * 676)::bigint as sparse_bits from w")
def embedding_bits(spark, d):
    return spark.createDataFrame([(p, M.embedding_bits(x)["compact"], M.embedding_bits(x)["sparse"]) for p, x in _measured_plans(spark, d).items()], "profile string, compact_bits long, sparse_bits long")


_GRID_R = (1 / 2, 1 / 3, 1 / 4, 1 / 5, 1 / 10)


@query(_BOTH + f"select round(r, 6) as r, sum(m)::bigint as width, greatest(1, ceil(ln(0.1) / ln(1 - pow(1 - 4 / sum(m), 35)) - 1e-9))::bigint as tables from (select r, ceil((b - 1) / (1 - exp(-r)) - 1e-9) as m from pub, (values {', '.join(f'({r!r}::double)' for r in _GRID_R)}) as g(r) where profile = 'voter') group by r")
def confidence_sizes(spark, d):
    rows, means = [], _measured_means(spark, d)["voter"]
    for r in _GRID_R:
        width = S.make_plan(means, r=r).width
        rows.append((round(r, 6), width, B.table_count(B.table_prob(4, width, 35))))
    return spark.createDataFrame(rows, "r double, width long, tables long")


@query(_BOTH + "select theta, width, k, round(pow(1 - theta / width, k), 9) as p, greatest(1, ceil(ln(0.1) / ln(1 - pow(1 - theta / width, k)) - 1e-9))::bigint as tables from w, (values " + ", ".join(f"({t}, {k})" for t in (4, 16) for k in (20, 25, 30, 35, 40)) + ") as x(theta, k)")
def table_counts(spark, d):
    rows = [(t, x.width, k, round(B.table_prob(t, x.width, k), 9), B.table_count(B.table_prob(t, x.width, k))) for t in (4, 16) for x in _measured_plans(spark, d).values() for k in (20, 25, 30, 35, 40)]
    return spark.createDataFrame(rows, "theta int, width long, k int, p double, tables long")


def _rule_counts(p: S.SizePlan, q: S.SizePlan):
    w = rules.Within
    return [("E1 voter", R.tables_for(rules.E1, p)), ("E1 bib", R.tables_for(rules.E1, q)), ("E2 joint", R.tables_for(rules.E2, p)), ("E3 first", R.tables_for(w(0, 4), p)), ("E3 not", R.tables_for(rules.Not(w(1, 4)), p)), ("PL voter", B.table_count(B.table_prob(4, p.width, 30))), ("PL bib", B.table_count(B.table_prob(4, q.width, 30))), ("bloom PL", B.table_count(B.table_prob(45, 2000, 30))), ("pivot PL", B.table_count(pivot.collision_prob(4.5) ** 5)), ("pivot PH", B.table_count(pivot.collision_prob(7.7) ** 5))]


@query(_BOTH + """, p as (select pow(1 - 4 / m0, 5) as f0, pow(1 - 4 / m1, 5) as f1, pow(1 - 8 / m2, 10) as f2, width from w where profile = 'voter'), q as (select * from w where profile = 'bib'),
n(rule, p) as (select 'E1 voter', f0 * f1 * f2 from p union all select 'E1 bib', pow(1 - 4 / m0, 5) * pow(1 - 4 / m1, 5) * pow(1 - 8 / m2, 12) from q
union all select 'E2 joint', 1 - (1 - f0 * f1) * (1 - f2) from p union all select 'E3 first', f0 from p union all select 'E3 not', 1 - f1 from p union all select 'PL voter', pow(1 - 4 / width, 30) from p union all select 'PL bib', pow(1 - 4 / width, 30) from q
union all select 'bloom PL', pow(1 - 45/2000, 30)) select rule, ceil(ln(0.1) / ln(1 - p) - 1e-9)::bigint as tables from n
union all select rule, ceil(ln(0.1) / ln(1 - pow(2 / sqrt(pi()) * x / 20000 * list_sum(list_transform(range(0, 20000), lambda i: exp(-pow((i + 0.5) * x / 20000, 2)))) - 2 / (sqrt(2 * pi()) * t) * (1 - exp(-t * t / 2)), 5)) - 1e-9)::bigint
from (select rule, 8.79 / d as t, 8.79 / d / sqrt(2) as x from (values ('pivot PL', 4.5), ('pivot PH', 7.7)) as d(rule, d))""")
def rule_table_counts(spark, d):
    plans = _measured_plans(spark, d)
    return spark.createDataFrame(_rule_counts(plans["voter"], plans["bib"]), "rule string, tables long")


@query(REC + f"select u, count(*)::bigint as n, round(1 - pow(1 - pow(1 - u / 120, 30), 6), 6) as voter, round(1 - pow(1 - pow(1 - u / 267, 30), 3), 6) as bib from (select (len(g0) + len(g1) - 2 * len(list_intersect(g0, g1)))::bigint as u from (select {O.gram_list('f0')} as g0, {O.gram_list('f1')} as g1 from rec)) group by u")
def collision_probability(spark, d):
    """The chance of a shared bucket at each distance between the first two fields of a record, with how many records are at it."""
    u = G.sparse_distance(G.gram_set("f0", 2, "AZ_"), G.gram_set("f1", 2, "AZ_")).cast("long")
    chance = lambda width, tables: F.round(B.recall(B.table_prob(F.col("u"), width, 30), tables), 6)
    return records(spark, d).groupBy(u.alias("u")).agg(F.count(F.lit(1)).alias("n")).select("u", "n", chance(120, 6).alias("voter"), chance(267, 3).alias("bib"))


# compact vectors -------------------------------------------------------------------------------------------------


@query(REC + " union all ".join(f"select id, {i} as attr, array_to_string({O.position_list(VOTER, i)}, ',') as positions from rec" for i in range(4)))
def affine_positions(spark, d):
    return records(spark, d).select("id", F.posexplode(F.array(*(F.array_join(C.positions(a, VOTER), ",") for a in VOTER.attributes))).alias("attr", "positions"))


_VEC = O.with_(O.words_cte(), O.records_cte(), O.vectors_cte(VOTER, "rec", "v"))


@query(_VEC + "select id, v0, v1 from v")
def compact_vectors(spark, d):
    return C.embed(records(spark, d), VOTER)


query(_VEC + "select id, v0, v1 from v", "embed_by_bit_or")(lambda spark, d: C.embed_agg(records(spark, d), VOTER))
query(_VEC + "select id, v0, v1 from v", "embed_arrow")(lambda spark, d: C.embed_arrow(records(spark, d), VOTER))


@query(O.with_(O.words_cte(), O.records_cte("bib"), O.vectors_cte(BIB, "rec", "v")) + f"select id, {', '.join(BIB.word_names())} from v")
def compact_vectors_long(spark, d):
    return C.embed(records(spark, d, "bib"), BIB)


@query(_VEC + f", g as (select id, {GRAM_FIELDS} from rec) select {', '.join(f'round(avg({f} - bit_count(v0 & {VOTER.attribute_mask(i)[0]}) - bit_count(v1 & {VOTER.attribute_mask(i)[1]})), 6) as c{i}' for i, f in enumerate(FIELDS))} from v join g using (id)")
def collision_expectation(spark, d):
    r = records(spark, d)
    both = C.embed(r, VOTER, ("id", *FIELDS))
    bits = lambda i: sum((F.bit_count(F.col(f"v{w}").bitwiseAND(F.lit(m))) for w, m in enumerate(VOTER.attribute_mask(i))), F.lit(0))
    return both.agg(*(F.round(F.avg(F.size(G.gram_set(f, 2, "AZ_")) - bits(i)), 6).alias(f"c{i}") for i, f in enumerate(FIELDS)))


@query(_VEC + f", p as (select v.id, v.v0 as a0, v.v1 as a1, w.v0 as b0, w.v1 as b1 from v join v w on w.id = v.id + 1) select id, {', '.join(f'{O.distance(VOTER, i)}::bigint as d{i}' for i in range(4))}, {O.distance(VOTER)}::bigint as d from p")
def compact_distances(spark, d):
    v = C.embed(records(spark, d), VOTER)
    p = v.select("id", F.col("v0").alias("a0"), F.col("v1").alias("a1")).join(v.select((F.col("id") - 1).alias("id"), F.col("v0").alias("b0"), F.col("v1").alias("b1")), "id")
    return p.select("id", *(rules.distance(VOTER, VOTER.attribute_mask(i)).cast("long").alias(f"d{i}") for i in range(4)), rules.distance(VOTER).cast("long").alias("d"))


# blocking --------------------------------------------------------------------------------------------------------


@query(_VEC + f", {O.keys_cte(RECORD.tables(), 'v', 'k')} select s, l, k0, k1, id from k")
def block_keys(spark, d):
    return L.block_keys(C.embed(records(spark, d), VOTER), RECORD.tables()).select("s", "l", "k0", "k1", "id")


@query(_VEC + f", {O.keys_cte(RECORD.tables(), 'v', 'k')} select count(*)::bigint as n, (select count(*) from v)::bigint * {len(RECORD.tables())} as expected from k")
def index_rows(spark, d):
    v = C.embed(records(spark, d), VOTER)
    n = v.agg((F.count(F.lit(1)) * len(RECORD.tables())).alias("expected"))
    return L.build_index(v, RECORD.tables()).agg(F.count(F.lit(1)).alias("n")).crossJoin(n)


_SIZES = ", z as (select s, l, k0, k1, count(*) as n from k group by all) "


@query(_VEC + f", {O.keys_cte(RECORD.tables(), 'v', 'k')}{_SIZES} select s, l, count(*)::bigint as buckets, max(n)::bigint as largest, round(avg(n), 6) as mean, sum(n * (n - 1) // 2)::bigint as pairs from z group by s, l")
def bucket_stats(spark, d):
    return M.bucket_stats(L.block_keys(C.embed(records(spark, d), VOTER), RECORD.tables()))


@query(_VEC + f", {O.keys_cte(RECORD.tables(), 'v', 'k')}{_SIZES} select l, quantile_cont(n, 0.5) as median, quantile_cont(n, 0.99) as p99 from z group by l")
def bucket_percentiles(spark, d):
    sizes = L.block_keys(C.embed(records(spark, d), VOTER), RECORD.tables()).groupBy("l", "k0", "k1").agg(F.count(F.lit(1)).alias("n"))
    return sizes.groupBy("l").agg(F.expr("percentile(n, 0.5)").alias("median"), F.expr("percentile(n, 0.99)").alias("p99"))


@query(_VEC + f", {O.keys_cte(RECORD.tables(), 'v', 'k')}{_SIZES} select l, true as near from z group by l")
def bucket_ndv(spark, d):
    """Whether both sketches are within 10 % of the exact number of keys in each table."""
    n = M.bucket_stats(L.block_keys(C.embed(records(spark, d), VOTER), RECORD.tables())).select("l", "buckets")
    off = lambda c: F.abs(F.col(c) - F.col("n")) <= 0.1 * F.col("n")
    return bucket_sketches(spark, d).join(n.withColumnRenamed("buckets", "n"), "l").select("l", (off("buckets") & off("sketched")).alias("near"))


def bucket_sketches(spark, d):
    return L.block_keys(C.embed(records(spark, d), VOTER), RECORD.tables()).groupBy("l").agg(F.approx_count_distinct(F.struct("k0", "k1")).alias("buckets"), F.hll_sketch_estimate(F.hll_sketch_agg(F.xxhash64("k0", "k1"))).alias("sketched"))


@query(_VEC + f", {O.keys_cte(RECORD.tables(), 'v', 'k')}{_SIZES} select l, k0, k1, n::bigint as n from z where n > 1 order by n desc, l, k0, k1 limit 20")
def largest_buckets(spark, d):
    sizes = L.block_keys(C.embed(records(spark, d), VOTER), RECORD.tables()).groupBy("l", "k0", "k1").agg(F.count(F.lit(1)).alias("n"))
    return sizes.filter("n > 1").orderBy(F.desc("n"), "l", "k0", "k1").limit(20)


_POS_SQL = sparse.draw_positions()
_SPARSE = REC + ", g as (select id, " + " || ".join(f"list_transform({O.gram_list(f)}, lambda x: x + {k * 729})" for k, f in enumerate(FIELDS)) + " as g from rec), k as (" + " union all ".join(f"select id, {n} as l, array_to_string(list_sort(list_intersect(g, {p}::bigint[])), ',') as key from g" for n, p in enumerate(_POS_SQL)) + "), z as (select l, key, count(*) as n from k group by all) "


@query(_SPARSE + "select l, count(*)::bigint as buckets, max(n)::bigint as largest, round(avg(n), 6) as mean from z group by l")
def sparse_bucket_stats(spark, d):
    return sparse.bucket_stats(sparse.block_keys(records(spark, d)))


# linkage ---------------------------------------------------------------------------------------------------------

_PL, _PH = O.pair_setup(VOTER), O.pair_setup(VOTER, "PH")
_CAND = O.with_(*_PL, O.candidates_cte(RECORD))


@query(O.with_(O.words_cte(), O.records_cte(), O.distinct_cte(), O.pair_ctes("PL")) + "select id_a, id as id_b, f0, f1, f2, f3, ops, attrs from made")
def perturb_light(spark, d):
    return X.made(spark, d, "PL")


@query(O.with_(O.words_cte(), O.records_cte(), O.distinct_cte(), O.pair_ctes("PH")) + "select id_a, id as id_b, f0, f1, f2, f3, ops, attrs from made")
def perturb_heavy(spark, d):
    return X.made(spark, d, "PH")


@query(O.with_(O.words_cte(), O.records_cte(), O.distinct_cte(), O.pair_ctes("PL", ("sub",))) + "select id_a, id as id_b, f0, f1, f2, f3, ops, attrs from made")
def perturb_by_op(spark, d):
    return X.made(spark, d, "PL", ("sub",))


@query(_CAND + "select id_a, id_b from cand")
def record_candidates(spark, d):
    va, vb, _ = X.vectors(spark, d)
    return L.candidates(va, vb, RECORD).select("id_a", "id_b")


for _how, _args in {"dedup_first_table": {}, "dedup_distinct": {"dedup": "distinct"}, "dedup_iterative": {"dedup": "iterative"}, "broadcast_candidates": {"strategy": "broadcast"}, "shuffle_hash_candidates": {"strategy": "shuffle_hash"}, "salted_candidates": {"salt": 4}}.items():
    query(_CAND + "select id_a, id_b from cand", _how)(lambda spark, d, a=_args: L.candidates(*X.vectors(spark, d)[:2], RECORD, **a).select("id_a", "id_b"))

_D4 = ", ".join(f"{O.distance(VOTER, i)}::int as d{i}" for i in range(4))
_MATCH = f", found as (select id_a, id_b, {_D4} from cand where {O.rule_sql(rules.RecordWithin(4), VOTER)})"


@query(_CAND + _MATCH + " select id_a, id_b, d0, d1, d2, d3 from found")
def record_matches(spark, d):
    return X.record_matches(spark, d)


query(_CAND + f"select id_a, id_b, {_D4} from cand where {O.rule_sql(rules.all_within(4), VOTER)}", "record_matches_by_field")(lambda spark, d: L.classify(L.candidates(*X.vectors(spark, d)[:2], RECORD), VOTER, rules.all_within(4)).filter("matched").drop("matched"))


@query(_CAND + f", p as (select {O.distance(VOTER)} as dist from cand) select case when dist <= 4 then 'match' when dist <= 10 then 'possible' else 'non-match' end as grade, count(*)::bigint as n from p group by 1")
def match_grade(spark, d):
    p = L.candidates(*X.vectors(spark, d)[:2], RECORD)
    return p.groupBy(rules.grade(rules.distance(VOTER), 4, 10).alias("grade")).agg(F.count(F.lit(1)).alias("n"))


@query(_CAND + f"select count(*)::bigint as n, (count(*) filter ({O.rule_sql(rules.parse('f0<=2 AND NOT (f1<=0 OR record<=2)'), VOTER)}))::bigint as matched from cand")
def rule_filter(spark, d):
    p = L.classify(L.candidates(*X.vectors(spark, d)[:2], RECORD), VOTER, rules.parse("f0<=2 AND NOT (f1<=0 OR record<=2)"))
    return p.agg(F.count(F.lit(1)).alias("n"), F.count_if("matched").alias("matched"))


@query(_CAND + _MATCH + " select t.id_a, t.id_b, t.ops from truth t semi join found f on t.id_a = f.id_a and t.id_b = f.id_b")
def true_found(spark, d):
    return M.true_found(*X.matches_and_truth(spark, d)).select("id_a", "id_b", F.array_join("ops", ",").alias("ops"))


@query(_CAND + _MATCH + " select t.id_a, t.id_b, t.ops from truth t anti join found f on t.id_a = f.id_a and t.id_b = f.id_b")
def missed_pairs(spark, d):
    return M.missed(*X.matches_and_truth(spark, d)).select("id_a", "id_b", F.array_join("ops", ",").alias("ops"))


@query(_CAND + _MATCH + " select id from a where id not in (select id_a from found)")
def unmatched_records(spark, d):
    va, vb, _ = X.vectors(spark, d)
    return va.join(X.light_matches(va, vb, VOTER).select(F.col("id_a").alias("id")), "id", "left_anti").select("id")


@query(_CAND + _MATCH + " select case when f.id_a is null then 'missed' when t.id_a is null then 'extra' else 'found' end as outcome, count(*)::bigint as n from found f full join truth t on t.id_a = f.id_a and t.id_b = f.id_b group by 1")
def match_report(spark, d):
    return L.report(*X.matches_and_truth(spark, d))


@query(_CAND + _MATCH + " select f.id_a, f.id_b, a.f0 as f0_a, a.f2 as f2_a, b.f0 as f0_b, b.f2 as f2_b from found f join a on a.id = f.id_a join b on b.id = f.id_b")
def match_fields(spark, d):
    a, b, _ = X.pair(spark, d)
    return L.attach_fields(X.light_matches(C.embed(a, VOTER), C.embed(b, VOTER), VOTER).select("id_a", "id_b"), a, b, ("f0", "f2")).select("id_a", "id_b", "f0_a", "f2_a", "f0_b", "f2_b")


@query(_CAND + _MATCH + " select id_b, id_a, dist from (select id_b, id_a, d0 + d1 + d2 + d3 as dist, row_number() over (partition by id_b order by d0 + d1 + d2 + d3, id_a) as r from found) where r = 1")
def best_match(spark, d):
    return L.best_match(X.record_matches(spark, d))


@query()
def one_to_one(spark, d):
    return L.one_to_one(X.record_matches(spark, d))


@query(_CAND + f"select {O.distance(VOTER)}::int as dist, count(*)::bigint as n from cand group by 1")
def distance_histogram(spark, d):
    return M.distance_histogram(L.classify(L.candidates(*X.vectors(spark, d)[:2], RECORD), VOTER, rules.RecordWithin(4)))


@query(_CAND + "select (select count(*) from raw)::bigint as raw_pairs, (select count(*) from cand)::bigint as distinct_pairs")
def redundancy(spark, d):
    va, vb, _ = X.vectors(spark, d)
    return L.raw_pairs(va, vb, RECORD.tables()).agg(F.count(F.lit(1)).alias("raw_pairs"), F.count_distinct("id_a", "id_b").alias("distinct_pairs"))


query(_CAND + "select count(*)::bigint as pairs, count(distinct id_a)::bigint as a_side, count(distinct id_b)::bigint as b_side from cand", "distinct_pairs")(lambda spark, d: L.candidates(*X.vectors(spark, d)[:2], RECORD).agg(F.count(F.lit(1)).alias("pairs"), F.count_distinct("id_a").alias("a_side"), F.count_distinct("id_b").alias("b_side")))


def quality_sql(method: str, scheme: str, found: str = "found", cand: str = "cand") -> str:
    return f""" select '{method}' as method, '{scheme}' as scheme, t as n_true, c as n_cand, f as n_found, round(f / t, 6) as pc, round(f / c, 6) as pq, round(1 - c::double / (na * nb), 6) as rr from (select (select count(*) from truth)::bigint as t, (select count(*) from {cand})::bigint as c,
 (select count(*) from truth t semi join {found} f on t.id_a = f.id_a and t.id_b = f.id_b)::bigint as f, (select count(*) from a)::double as na, (select count(*) from b)::double as nb)"""


@query(_CAND + _MATCH + quality_sql("compact", "PL"))
def quality_measures(spark, d):
    return X.method_quality(spark, d, "compact", "PL")


_BY_OP = _CAND + _MATCH + " select {0}, count(*)::bigint as n, round(avg((f.id_a is not null)::int), 6) as pc from truth t left join found f on t.id_a = f.id_a and t.id_b = f.id_b {1}"


@query(_BY_OP.format("t.ops as op", "group by 1"))
def pc_by_operation(spark, d):
    return X.by_op(spark, d).groupBy("op").agg(F.count(F.lit(1)).alias("n"), F.round(F.avg("hit"), 6).alias("pc"))


_SLICES = _CAND + _MATCH + ", sl as (select t.ops as op, dd.lang, l.quality::int as quality, (f.id_a is not null)::int as hit from truth t left join found f on t.id_a = f.id_a and t.id_b = f.id_b join documents dd on dd.doc_id = t.id_a // 100000 left join labels l on l.doc_id = dd.doc_id)"
_AGG = "count(*)::bigint as n, round(avg(hit), 6) as pc"


@query(_SLICES + f" select op, lang, quality, {_AGG}, grouping(op, lang, quality)::bigint as g from sl group by cube (op, lang, quality)")
def pc_cube(spark, d):
    return X.slices(spark, d).cube("op", "lang", "quality").agg(F.count(F.lit(1)).alias("n"), F.round(F.avg("hit"), 6).alias("pc"), F.grouping_id().alias("g"))


@query(_SLICES + f" select lang, op, {_AGG}, grouping(lang, op)::bigint as g from sl group by rollup (lang, op)")
def pc_rollup(spark, d):
    return X.slices(spark, d).rollup("lang", "op").agg(F.count(F.lit(1)).alias("n"), F.round(F.avg("hit"), 6).alias("pc"), F.grouping_id().alias("g"))


@query(_SLICES + f" select lang, op, {_AGG} from sl group by grouping sets ((lang), (op))")
def pc_grouping_sets(spark, d):
    return X.slices(spark, d).groupingSets([["lang"], ["op"]], "lang", "op").agg(F.count(F.lit(1)).alias("n"), F.round(F.avg("hit"), 6).alias("pc"))


@query(_SLICES + " select lang, round(avg(hit) filter (op = 'sub'), 6) as sub, round(avg(hit) filter (op = 'ins'), 6) as ins, round(avg(hit) filter (op = 'del'), 6) as del from sl group by lang")
def method_matrix(spark, d):
    out = X.slices(spark, d).groupBy("lang").pivot("op", ["sub", "ins", "del"]).agg(F.round(F.avg("hit"), 6))
    return out.select("lang", "sub", "ins", "del")


@query(_CAND + f", h as (select {O.distance(VOTER)} as dist, count(*) as n from truth t join cand c on t.id_a = c.id_a and t.id_b = c.id_b group by 1) select dist::int as dist, round(sum(n) over (order by dist) / (select count(*) from truth), 6) as pc from h")
def cumulative_pc(spark, d):
    """PC of blocking by the distance up to which true pairs count: whether blocking makes a true pair a candidate is seen on its vectors."""
    from pyspark.sql import Window

    va, vb, t = X.vectors(spark, d)
    words = lambda df, x: df.select(F.col("id").alias(f"id_{x}"), *(F.col(f"v{w}").alias(f"{x}{w}") for w in range(VOTER.words)))
    pairs = t.select("id_a", "id_b").join(words(va, "a"), "id_a").join(words(vb, "b"), "id_b").filter(L.is_candidate(RECORD))
    true = L.classify(pairs, VOTER, rules.RecordWithin(4))
    h = M.distance_histogram(true).crossJoin(t.agg(F.count(F.lit(1)).alias("all")))
    return h.select("dist", F.round(F.sum("n").over(Window.orderBy("dist").rowsBetween(Window.unboundedPreceding, 0)) / F.col("all"), 6).alias("pc"))


# rule-aware blocking ---------------------------------------------------------------------------------------------

_E1 = R.compile(rules.E1, VOTER)
def _rule_query(name: str, rule: rules.Rule, plan=VOTER, sql: bool = True, **how):
    """A rule whose generator is a single field meets about as many pairs as there are: DuckDB's DISTINCT over them is too slow
    on whole tables, so those have no SQL here and are tested against brute force."""
    block = R.compile(rule, plan, **how)
    setup = O.with_(*O.pair_setup(plan, "PH"), O.candidates_cte(block))
    found = f", found as (select id_a, id_b from cand where {O.rule_sql(rule, plan)})"
    query(setup + found + quality_sql(name, "PH") if sql else None, f"{name}_quality")(lambda spark, d: X.rule_quality(spark, d, name, rule, plan, block))
    return block, setup, found


_b, _s, _f = _rule_query("rule_and", rules.E1)
query(_s + "select count(*)::bigint as n, sum(id_a % 1000)::bigint as a, sum(id_b % 1000)::bigint as b from cand", "rule_and_candidates")(lambda spark, d: L.candidates(*X.vectors(spark, d, "PH")[:2], _E1).agg(F.count(F.lit(1)).alias("n"), F.sum(F.col("id_a") % 1000).alias("a"), F.sum(F.col("id_b") % 1000).alias("b")))
query(_s + _f + " select id_a, id_b from found", "rule_and_pairs")(lambda spark, d: L.classify(L.candidates(*X.vectors(spark, d, "PH")[:2], _E1), VOTER, rules.E1).filter("matched").select("id_a", "id_b"))
_RULES = {
    "rule_or": (rules.E2, {"or_tables": "joint"}), "rule_or_independent": (rules.E2, {}), "rule_not": (rules.E3, {"not_mode": "blocking", "sql": False}),
    "rule_not_verified": (rules.E3, {"sql": False}), "rule_dnf": (rules.DNF, {}), "rule_cnf": (rules.CNF, {"or_tables": "joint", "sql": False}),
}
for _name, (_rule, _how2) in _RULES.items():
    _rule_query(_name, _rule, **_how2)

#: Record-level blocking as the foil of each rule: its threshold is the sum of the rule's, of an OR the larger branch's.
for _name, _rule, _theta in (("record_and", rules.E1, 16), ("record_or", rules.E2, 8), ("record_not", rules.E3, 4)):
    _block = R.record_plan(VOTER, theta=_theta)
    query(O.with_(*_PH, O.candidates_cte(_block)) + f", found as (select id_a, id_b from cand where {O.rule_sql(_rule, VOTER)})" + quality_sql(_name, "PH"), f"{_name}_quality")(lambda spark, d, n=_name, r=_rule, b=_block: X.rule_quality(spark, d, n, r, VOTER, b))


def queries() -> dict[str, Query]:
    from linkforge import queries_methods, queries_more, queries_surface  # noqa: F401  register the rest

    return dict(QUERIES)


def oracles() -> dict[str, str]:
    queries()
    return dict(ORACLES)
