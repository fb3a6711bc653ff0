"""Further queries: baselines, sweeps, other record sets, generic operators, streams."""

from __future__ import annotations

import uuid

import pandas as pd
from pyspark.sql import Window
from pyspark.sql import functions as F
from pyspark.sql import types as T

from linkforge import experiments as X
from linkforge import oracle as O
from linkforge.baselines import bloom, minhash, pivot
from linkforge.functions import normalize as N
from linkforge.functions import qgram as G
from linkforge.functions.normalize import FIELDS
from linkforge.operators import compact as C
from linkforge.operators import exact
from linkforge.operators import linkage as L
from linkforge.operators import metrics as M
from linkforge.plans import bitlsh as B
from linkforge.plans import rulelsh as R
from linkforge.plans import rules
from linkforge.queries import _CAND, _D4, _MATCH, _PH, BIB, REC, RECORD, VOTER, docs, query, records, table
from linkforge.session import materialize, shared_path
from linkforge.streaming import ops as St

# baselines -------------------------------------------------------------------------------------------------------


def _bloom_list(f: str, offset: int) -> str:
    grams = f"list_distinct(list_transform(range(1, length(coalesce({f}, ''))), lambda i: substr({f}, i, 2)))"
    number = lambda h: f"(('0x' || substr({h}(g), 1, 15))::bigint % 500)"
    return f"list_distinct(flatten(list_transform({grams}, lambda g: list_transform(range(0, 15), lambda i: ({number('md5')} + i * {number('sha1')}) % 500 + {offset}))))"


_BLOOM_JOINED = " || ".join(_bloom_list(f, 500 * i) for i, f in enumerate(FIELDS))
_NB = bloom.PLAN.words
_BLOOM_W = ", ".join(f"v{w}" for w in range(_NB))


@query(O.with_(O.words_cte(), O.records_cte(), O.pack_cte(_BLOOM_JOINED, _NB, "rec", "v")) + f"select id, {_BLOOM_W} from v")
def bloom_filters(spark, d):
    return bloom.embed(records(spark, d))


_OTHER = "substr(f0, 1, 1) || case when substr(f0, 2, 1) = 'A' then 'E' else 'A' end || substr(f0, 3)"


@query(REC + f"select s1, length(s1)::bigint as letters, len(list_distinct(x || y))::bigint - len(list_intersect(x, y))::bigint as distance from (select s1, {_bloom_list('s1', 0)} as x, {_bloom_list('s2', 0)} as y from (select distinct f0 as s1, {_OTHER} as s2 from rec))")
def bloom_length_effect(spark, d):
    """How far one changed letter moves the filter of each distinct first field, by its length."""
    other = F.concat(F.substring("f0", 1, 1), F.when(F.substring("f0", 2, 1) == "A", "E").otherwise("A"), F.expr("substring(f0, 3)"))
    names = records(spark, d).select(F.col("f0").alias("s1"), other.alias("s2")).distinct()
    x = names.select("s1", bloom.filter_positions(F.col("s1")).alias("x"), bloom.filter_positions(F.col("s2")).alias("y"))
    return x.select("s1", F.length("s1").cast("long").alias("letters"), G.sparse_distance(F.col("x"), F.col("y")).cast("long").alias("distance"))


def _minhash_sql(tables: int, source: str = "rec") -> str:
    grams = " || ".join(O.gram_list(f) for f in FIELDS)
    perms = minhash.permutations(minhash.K, tables)
    low = lambda p: "array_to_string([" + ", ".join(f"list_min(list_transform(g, lambda x: (x * {a} + {b}) % {2**31 - 1}))" for a, b in p) + "], ',')"
    return f"(select id, g, unnest([{', '.join(map(str, range(tables)))}]) as l, unnest([{', '.join(low(p) for p in perms)}]) as key from (select id, list_distinct({grams}) as g from {source}) where len(g) > 0)"


@query(REC + f"select id, l, key from {_minhash_sql(30)}")
def minhash_signatures(spark, d):
    return minhash.signatures(records(spark, d))


_PAIRED = O.with_(O.words_cte(), O.records_cte(), O.distinct_cte(), O.pair_ctes("PL"))


# all pairs -------------------------------------------------------------------------------------------------------

_ALL = O.with_(*O.pair_setup(VOTER)) + ", p as (select x.id as id_a, y.id as id_b, x.v0 as a0, x.v1 as a1, y.v0 as b0, y.v1 as b1 from va x, vb y)"


@query(_ALL + f"select id_a, id_b, {O.distance(VOTER)}::bigint as d from p where {O.rule_sql(rules.RecordWithin(4), VOTER)}")
def allpairs_hamming(spark, d):
    va, vb, _ = X.vectors(spark, d)
    pairs = exact.hamming_pairs(va, vb, VOTER, rules.RecordWithin(4))
    return pairs.select("id_a", "id_b", L.total_distance(pairs).cast("long").alias("d"))


@query(_PAIRED + "select x.id as id_a, y.id as id_b from a x, b y where abs(length(x.f0) - length(y.f0)) <= 1 and abs(length(x.f1) - length(y.f1)) <= 1 and levenshtein(x.f0, y.f0) <= 1 and levenshtein(x.f1, y.f1) <= 1 and levenshtein(x.f2, y.f2) <= 2 and levenshtein(x.f3, y.f3) <= 1")
def exact_edit_pairs(spark, d):
    a, b, _ = X.pair(spark, d)
    return exact.similar_pairs(a, b, (1, 1, 2, 1))


@query(_PAIRED + "select count(*)::bigint as n from a x join b y on abs(length(x.f2) - length(y.f2)) <= 1")
def length_window_join(spark, d):
    a, b, _ = X.pair(spark, d)
    return exact.length_window_count(a, b, "f2", 1)


# sweeps and repeated runs ----------------------------------------------------------------------------------------


@query(_CAND + _MATCH + f", p as (select t.id_a, t.id_b, x.v0 as a0, x.v1 as a1, y.v0 as b0, y.v1 as b1 from truth t join va x on x.id = t.id_a join vb y on y.id = t.id_b), w as (select id_a, id_b from p where {O.rule_sql(rules.RecordWithin(4), VOTER)}) select count(*)::bigint as n_within, (count(*) filter (f.id_a is not null))::bigint as n_found, round(avg((f.id_a is not null)::int), 6) as pc from w left join found f on f.id_a = w.id_a and f.id_b = w.id_b")
def guarantee_check(spark, d):
    va, vb, t = X.vectors(spark, d)
    both = t.select("id_a", "id_b").join(va.select(F.col("id").alias("id_a"), F.col("v0").alias("a0"), F.col("v1").alias("a1")), "id_a").join(vb.select(F.col("id").alias("id_b"), F.col("v0").alias("b0"), F.col("v1").alias("b1")), "id_b").filter(rules.RecordWithin(4).to_column(VOTER))
    found = X.record_matches(spark, d).select("id_a", "id_b", F.lit(1).alias("f"))
    x = both.join(found, ["id_a", "id_b"], "left").select(F.col("f").isNotNull().alias("hit"))
    return x.agg(F.count(F.lit(1)).alias("n_within"), F.count_if("hit").alias("n_found"), F.round(F.avg(F.col("hit").cast("int")), 6).alias("pc"))


# rules as set operations -----------------------------------------------------------------------------------------

@query(_CAND + ", " + O.candidates_cte(R.record_plan(VOTER, seed=99), "c2").replace("ka as", "ka2 as").replace("kb as", "kb2 as").replace("raw as", "raw2 as").replace("from ka x join kb y", "from ka2 x join kb2 y").replace("from raw", "from raw2") + "select 'union' as op, count(*)::bigint as n from (select id_a, id_b from cand union select id_a, id_b from c2) union all select 'intersect', count(*) from (select id_a, id_b from cand intersect select id_a, id_b from c2) union all select 'except', count(*) from (select id_a, id_b from cand except select id_a, id_b from c2)")
def candidate_overlap(spark, d):
    """Pairs of either set of tables, of both, and of the first alone: one join, and on a pair's vectors which sets it is in."""
    va, vb, _ = X.vectors(spark, d)
    first, second = RECORD, R.record_plan(VOTER, seed=99)
    both = R.BlockPlan((*first.generators, *(tuple(B.Table(1, t.l, t.words) for t in g) for g in second.generators)))
    met = L.candidates(va, vb, both).select(L.is_candidate(first).alias("x"), L.is_candidate(second).alias("y"))
    n = met.agg(F.count(F.lit(1)).alias("u"), F.count_if(F.col("x") & F.col("y")).alias("i"), F.count_if(F.col("x") & ~F.col("y")).alias("e"))
    return n.select(F.explode(F.array(*(F.struct(F.lit(op).alias("op"), F.col(c).alias("n")) for op, c in (("union", "u"), ("intersect", "i"), ("except", "e"))))).alias("r")).select("r.*")


# other record sets -----------------------------------------------------------------------------------------------

_SRC = O.with_(O.words_cte(), O.records_cte(), "r2 as (select rec.id, f0, f1, f2, f3, d.source as src from rec join documents d on d.doc_id = rec.doc_id)", O.vectors_cte(VOTER, "r2", "v", "id, src"))


def _many_sql() -> str:
    masks = RECORD.tables()
    return _SRC + f", {O.keys_cte(masks, 'v', 'k')}, p as (select distinct x.src as src_a, y.src as src_b, x.id as id_a, y.id as id_b, x.v0 as a0, x.v1 as a1, y.v0 as b0, y.v1 as b1 from k x join k y on x.s = y.s and x.l = y.l and x.k0 = y.k0 and x.k1 = y.k1 and x.src < y.src) select src_a, src_b, count(*)::bigint as n from p where {O.rule_sql(rules.RecordWithin(4), VOTER)} group by all"


@query(_many_sql())
def link_many_sources(spark, d):
    r = records(spark, d).join(docs(spark, d).select("doc_id", F.col("source").alias("src")), "doc_id").select("id", *FIELDS, "src")
    return L.link_many(r, VOTER, RECORD, rules.RecordWithin(4)).groupBy("src_a", "src_b").agg(F.count(F.lit(1)).alias("n"))


@query()
def dedupe_clusters(spark, d):
    return L.dedupe(N.distinct_records(records(spark, d)), VOTER, RECORD, rules.RecordWithin(4))


@query(O.with_(O.words_cte(), O.records_cte(), O.words_cte("benchmark", "item_id").replace("words as", "bw as"), O.records_cte("voter", "brec", "bw"), O.vectors_cte(VOTER, "brec", "va"), O.vectors_cte(VOTER, "rec", "vb"), O.candidates_cte(RECORD)) + f"select id_a, id_b from cand where {O.rule_sql(rules.RecordWithin(4), VOTER)}")
def passage_link(spark, d):
    a = N.shingle(table(spark, d, "benchmark"), "voter", "item_id")
    return L.link(a, records(spark, d), VOTER, RECORD, rules.RecordWithin(4)).select("id_a", "id_b")


_NULLED = "rn as (select id, f0, case when id % 11 = 0 then null else f1 end as f1, f2, case when id % 13 = 0 then substr(f3, 1, 1) else f3 end as f3 from rec)"


@query(_CAND + _MATCH + ", r as (select id_b, id_a, d0 + d1 + d2 + d3 as dist from found) select id_b, id_a, rank() over w as rnk, dense_rank() over w as dense, row_number() over (partition by id_b order by dist, id_a) as num, ntile(2) over (partition by id_b order by dist, id_a) as half from r window w as (partition by id_b order by dist)")
def match_ranks(spark, d):
    p = X.record_matches(spark, d)
    p = p.select("id_b", "id_a", L.total_distance(p).alias("dist"))
    w, u = Window.partitionBy("id_b").orderBy("dist"), Window.partitionBy("id_b").orderBy("dist", "id_a")
    return p.select("id_b", "id_a", F.rank().over(w).cast("long").alias("rnk"), F.dense_rank().over(w).cast("long").alias("dense"), F.row_number().over(u).cast("long").alias("num"), F.ntile(2).over(u).cast("long").alias("half"))


@query(_CAND + _MATCH + " select id_a, id_b, d0 + d1 + d2 + d3 as dist from found order by dist, id_a, id_b limit 25")
def nearest_pairs(spark, d):
    p = X.record_matches(spark, d)
    return p.select("id_a", "id_b", L.total_distance(p).alias("dist")).orderBy("dist", "id_a", "id_b").limit(25)


# functions and generic operators ---------------------------------------------------------------------------------


@query(REC + "select id, lower(f0) as lo, reverse(f0) as rev, substr(f0, 2, 3) as mid, length(f2)::bigint as len, strpos(f2, '_')::bigint as at, translate(f0, 'AEIOU', '12345') as tr, replace(f2, '_', '-') as rep, f0 || '-' || f1 as cat, len(string_split(f2, '_'))::bigint as parts, regexp_replace(f0, '[AEIOU]', '', 'g') as con, ascii(f0)::bigint as asc0, chr(65) as chr0, levenshtein(f0, f1)::bigint as lev, md5(f0) as md, sha256(f0) as sha, lpad(f3, 12, '.') as pad from rec")
def string_functions(spark, d):
    c = F.col
    return records(spark, d).select(
        "id", F.lower("f0").alias("lo"), F.reverse("f0").alias("rev"), F.substring("f0", 2, 3).alias("mid"), F.length("f2").cast("long").alias("len"), F.locate("_", "f2").cast("long").alias("at"), F.translate("f0", "AEIOU", "12345").alias("tr"),
        F.replace(c("f2"), F.lit("_"), F.lit("-")).alias("rep"), F.concat_ws("-", "f0", "f1").alias("cat"), F.size(F.split("f2", "_")).cast("long").alias("parts"), F.regexp_replace("f0", "[AEIOU]", "").alias("con"), F.ascii("f0").cast("long").alias("asc0"), F.char(F.lit(65)).alias("chr0"),
        F.levenshtein("f0", "f1").cast("long").alias("lev"), F.md5(c("f0").cast("binary")).alias("md"), F.sha2("f0", 256).alias("sha"), F.lpad("f3", 12, ".").alias("pad"),
    )


@query("select event_id, event_id & 12 as a, event_id | 5 as o, xor(event_id, 255) as x, ~event_id as n, event_id << 3 as l, event_id >> 2 as r, bit_count(event_id)::bigint as c, event_id % 7 as m, round(pow(event_id, 0.5), 6) as p, round(exp(-event_id / 1000.0), 6) as e, round(ln(event_id + 1), 6) as g, ceil(event_id / 3)::bigint as ce, floor(event_id / 3)::bigint as fl, abs(event_id - 50) as ab, greatest(event_id, 100) as gr, least(event_id, 100) as le from events")
def bit_functions(spark, d):
    i = F.col("event_id")
    return table(spark, d, "events").select(
        "event_id", i.bitwiseAND(12).alias("a"), i.bitwiseOR(5).alias("o"), i.bitwiseXOR(255).alias("x"), F.bitwise_not(i).alias("n"), F.shiftleft(i, 3).alias("l"), F.shiftright(i, 2).alias("r"), F.bit_count(i).cast("long").alias("c"), F.pmod(i, F.lit(7)).alias("m"),
        F.round(F.pow(i, F.lit(0.5)), 6).alias("p"), F.round(F.exp(-i / 1000.0), 6).alias("e"), F.round(F.ln(i + 1), 6).alias("g"), F.ceil(i / 3).alias("ce"), F.floor(i / 3).alias("fl"), F.abs(i - 50).alias("ab"), F.greatest(i, F.lit(100).cast("long")).alias("gr"), F.least(i, F.lit(100).cast("long")).alias("le"),
    )


_AR = f"(select id, list_sort({O.gram_list('f0')}) as a, list_sort({O.gram_list('f1')}) as b from rec)"


@query(REC + f"select id, len(list_filter(a, lambda x: x % 2 = 0))::bigint as even, coalesce(list_sum(a), 0)::bigint as total, len(list_distinct(a || b))::bigint as uni, len(list_intersect(a, b))::bigint as inter, list_min(a) as low, list_max(a) as high, coalesce(list_position(a, list_max(a)), 0)::bigint as at, array_to_string(a[1:2], ',') as two, coalesce(bool_and_, true) as all_small from (select *, list_bool_and(list_transform(a, lambda x: x < 700)) as bool_and_ from {_AR})")
def array_functions(spark, d):
    r = records(spark, d).select("id", F.array_sort(G.gram_set("f0", 2, "AZ_")).alias("a"), F.array_sort(G.gram_set("f1", 2, "AZ_")).alias("b"))
    return r.select(
        "id", F.size(F.filter("a", lambda x: x % 2 == 0)).cast("long").alias("even"), F.aggregate("a", F.lit(0).cast("long"), lambda s, x: s + x).alias("total"), F.size(F.array_union("a", "b")).cast("long").alias("uni"), F.size(F.array_intersect("a", "b")).cast("long").alias("inter"),
        F.array_min("a").alias("low"), F.array_max("a").alias("high"), F.coalesce(F.array_position("a", F.array_max("a")), F.lit(0).cast("long")).alias("at"), F.array_join(F.slice("a", 1, 2), ",").alias("two"), F.forall("a", lambda x: x < 700).alias("all_small"),
    )


@query("select event_id, year(ts)::bigint as y, month(ts)::bigint as m, date_trunc('hour', ts)::timestamp as h, floor(epoch(ts))::bigint as sec, (ts + interval 90 minute)::timestamp as later, datediff('day', date '2024-01-01', ts::date)::bigint as days from events")
def date_functions(spark, d):
    return table(spark, d, "events").select("event_id", F.year("ts").cast("long").alias("y"), F.month("ts").cast("long").alias("m"), F.date_trunc("hour", "ts").cast("timestamp_ntz").alias("h"), F.unix_timestamp("ts").alias("sec"), (F.col("ts") + F.expr("interval 90 minutes")).alias("later"), F.datediff("ts", F.lit("2024-01-01").cast("date")).cast("long").alias("days"))


@query("select event_id, try_cast(json_extract_string(props, '$.k') as bigint) as k, json_valid(props) as ok from events")
def event_props(spark, d):
    return table(spark, d, "events").select("event_id", F.get_json_object("props", "$.k").try_cast("bigint").alias("k"), F.get_json_object("props", "$").isNotNull().alias("ok"))


@query(REC + ", " + _NULLED + " select id, coalesce(f1, f0) as c, nullif(f0, f1) as n, f1 is not distinct from f0 as same, f1 is null as missing from rn")
def null_functions(spark, d):
    r = records(spark, d).withColumn("f1", F.when(F.col("id") % 11 != 0, F.col("f1")))
    return r.select("id", F.coalesce("f1", "f0").alias("c"), F.nullif(F.col("f0"), F.col("f1")).alias("n"), F.col("f1").eqNullSafe(F.col("f0")).alias("same"), F.col("f1").isNull().alias("missing"))


@query("select l_returnflag, l_linestatus, sum(l_extendedprice::decimal(18,2))::decimal(38,2)::varchar as total, count(*)::bigint as n from lineitem group by rollup (l_returnflag, l_linestatus)")
def revenue_rollup(spark, d):
    x = table(spark, d, "lineitem").rollup("l_returnflag", "l_linestatus").agg(F.sum(F.col("l_extendedprice").cast("decimal(18,2)")).cast("decimal(38,2)").cast("string").alias("total"), F.count(F.lit(1)).alias("n"))
    return x.select("l_returnflag", "l_linestatus", "total", "n")


@F.udtf(returnType=T.StructType().add("pos", T.IntegerType()).add("gram", T.StringType()).add("ind", T.LongType()))
class GramRows:
    """The grams of a string, one a row: place, gram, number."""

    def eval(self, s: str, q: int):
        letters = N.ALPHABETS["AZ_"]
        for i in range(len(s or "") - q + 1):
            n = 0
            for c in s[i : i + q]:
                n = n * len(letters) + letters.index(c)
            yield i, s[i : i + q], n


@query(REC + f"select id, i::int as pos, substr(f0, i + 1, 2) as gram, ((strpos('{N.ALPHABETS['AZ_']}', substr(f0, i + 1, 1)) - 1) * 27 + strpos('{N.ALPHABETS['AZ_']}', substr(f0, i + 2, 1)) - 1)::bigint as ind from (select id, f0, unnest(range(0, length(f0) - 1)) as i from rec)")
def gram_rows(spark, d):
    spark.udtf.register("gram_rows", GramRows)
    view = f"records_{uuid.uuid4().hex}"
    records(spark, d).createOrReplaceTempView(view)
    return spark.sql(f"select id, pos, gram, ind from {view}, lateral gram_rows(f0, 2)")


@query(O.with_(*O.pair_setup(VOTER)) + ", " + O.keys_cte(RECORD.tables()[:1], "va", "ka") + ", z as (select k0, k1 from ka group by k0, k1 having count(*) > 1) select k0, k1, id from ka join z using (k0, k1)")
def bucket_members(spark, d):
    """(k0, k1, id) of every record that shares its bucket of the first table: sizes are joined back, no bucket is gathered."""
    va, _, _ = X.vectors(spark, d)
    k = L.block_keys(va, RECORD.tables()[:1]).select("k0", "k1", "id")
    several = k.groupBy("k0", "k1").agg(F.count(F.lit(1)).alias("n")).filter("n > 1").drop("n")
    return k.join(several, ["k0", "k1"], "left_semi")


@query(_CAND + "select id_a, id_b from cand")
def index_reuse(spark, d):
    va, vb, _ = X.vectors(spark, d)
    name = f"linkforge_index_{uuid.uuid4().hex}"
    L.save_index(L.block_keys(va, RECORD.tables()), name, path=shared_path(spark, "index"))
    n, on = VOTER.words, ["s", "l", "k0", "k1"]
    left = spark.table(name).select(*on, F.col("id").alias("id_a"), *(F.col(f"v{w}").alias(f"a{w}") for w in range(n)))
    right = L.block_keys(vb, RECORD.tables()).select(*on, F.col("id").alias("id_b"), *(F.col(f"v{w}").alias(f"b{w}") for w in range(n)))
    out = materialize(right.join(left, on).filter(L.first_table(RECORD.tables())).select("id_a", "id_b"), "probed")
    spark.sql(f"drop table {name}")
    return out


@query(_CAND + f"select count(*)::bigint as n, round(sum({O.distance(VOTER)}) / count(*), 6) as mean from cand")
def sql_functions(spark, d):
    """The vector distance as a SQL function that the optimizer inlines."""
    spark.sql("create or replace temporary function compact_distance(a0 bigint, a1 bigint, b0 bigint, b1 bigint) returns int return bit_count(a0 ^ b0) + bit_count(a1 ^ b1)")
    view = f"pairs_{uuid.uuid4().hex}"
    L.candidates(*X.vectors(spark, d)[:2], RECORD).createOrReplaceTempView(view)
    return spark.sql(f"select count(*) as n, round(sum(compact_distance(a0, a1, b0, b1)) / count(*), 6) as mean from {view}")


# streams ---------------------------------------------------------------------------------------------------------

_EV = f"ev as (select e.event_id as id, e.ts, e.user_id, e.event_type, r.f0, r.f1, r.f2, r.f3 from events e join rec r on r.id = (e.event_id % (select count(*) from documents)) * {N.STRIDE})"


def _events(spark, d):
    return St.source(spark, "parquet", f"{d}/events.parq*", table(spark, d, "events").schema)


def _arrivals(spark, d, stream=True):
    n = docs(spark, d).count()
    return St.registrations(_events(spark, d) if stream else table(spark, d, "events"), records(spark, d), n)


@query(O.with_(*O.pair_setup(VOTER)[:4], _EV, O.vectors_cte(VOTER, "a", "va"), O.vectors_cte(VOTER, "ev", "vb"), O.candidates_cte(RECORD)) + f"select id_a, id_b from cand where {O.rule_sql(rules.RecordWithin(4), VOTER)}")
def stream_probe(spark, d):
    a, _, _ = X.pair(spark, d)
    index = materialize(C.embed(a, VOTER), "index")
    return St.run(St.probe(_arrivals(spark, d), index, VOTER, RECORD, rules.RecordWithin(4)), label="probe").select("id_a", "id_b")


@query("select x.event_id as id_a, y.event_id as id_b from events x join events y on x.user_id = y.user_id and y.ts >= x.ts and y.ts <= x.ts + interval 1 hour and x.event_id <> y.event_id")
def stream_join(spark, d):
    e = _events(spark, d).select(F.col("event_id").alias("id"), "ts", "user_id")
    f = _events(spark, d).select(F.col("event_id").alias("id"), "ts", "user_id")
    return St.run(St.link_streams(e, f, "user_id"), label="join").select("id_a", "id_b")


@query("select event_id, user_id from events")
def stream_dedup(spark, d):
    e = _events(spark, d)
    return St.run(St.dedup(e.unionByName(e), ["event_id"]), label="dedup").select("event_id", "user_id")


def _rate_sql(kind):
    return {
        "tumbling": "select w as start, w + interval 1 hour as end, event_type, count(*)::bigint as n from (select date_trunc('hour', ts)::timestamp as w, event_type from events) group by all",
        "sliding": "select w as start, w + interval 2 hour as end, event_type, count(*)::bigint as n from (select unnest([date_trunc('hour', ts)::timestamp, date_trunc('hour', ts)::timestamp - interval 1 hour]) as w, event_type from events) group by all",
        "session": "select min(ts)::timestamp as start, (max(ts) + interval 30 minute)::timestamp as end, event_type, count(*)::bigint as n from (select *, sum(fresh) over (partition by event_type order by ts) as g from (select *, (coalesce(ts - lag(ts) over (partition by event_type order by ts) >= interval 30 minute, true))::int as fresh from events)) group by event_type, g",
    }[kind]


for _kind in ("tumbling", "sliding", "session"):
    query(_rate_sql(_kind), f"stream_{_kind}")(lambda spark, d, k=_kind: St.run(St.rates(_events(spark, d), k), "complete", label=k))


@query("select count(*)::bigint as n from events")
def stream_scan(spark, d):
    return St.run(_events(spark, d).agg(F.count(F.lit(1)).alias("n")), "complete", "scan")


@query(O.with_(O.words_cte(), O.records_cte(), _EV) + ", q as (select id, f0 as key, floor(epoch(ts))::bigint as t from ev), l as (select *, unnest([t // 3600, t // 3600 + 1]) as bin from q) select x.id as id_a, y.id as id_b from l x join q y on x.key = y.key and x.bin = y.t // 3600 and y.t >= x.t and y.t <= x.t + 3600 and (x.t < y.t or x.id < y.id)")
def interval_pairs(spark, d):
    return St.interval_pairs(_arrivals(spark, d, False), "f0")


@query("select event_id as id, lag(event_id) over (partition by user_id order by ts, event_id) as before from events")
def asof_registration(spark, d):
    return St.asof(table(spark, d, "events").withColumnRenamed("event_id", "id"), "user_id")


@query("select event_id, (count(*) over (partition by event_type order by floor(epoch(ts))::bigint range between 86400 preceding and current row))::bigint as n from events")
def moving_rate(spark, d):
    return St.moving_count(table(spark, d, "events"), "event_id", "event_type", 86400)
