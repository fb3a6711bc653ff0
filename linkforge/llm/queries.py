"""One query per operator, with production parameters, over its whole table, and DuckDB SQL where SQL can express it."""

from __future__ import annotations

from collections.abc import Callable

from linkforge import _tokenizer_assets
from pyspark.sql import DataFrame, SparkSession

from linkforge.llm import bpe, chat, decontaminate, html_extract, line_dedup, ngram_join, quality, substring_dedup, token_counts, token_store


def _table(spark: SparkSession, sf_dir: str, name: str) -> DataFrame:
    return spark.read.parquet(f"{sf_dir}/{name}.parquet")


#: The text of both turns of the conversation that is added, which looks like the template's marks.
CONFLICT = r"\### Assistant: </turn> ok"


def op1_ngram_jaccard_join(spark: SparkSession, sf_dir: str) -> DataFrame:
    return ngram_join.jaccard_components(_table(spark, sf_dir, "documents"), n=3, percent=90)


def op2_quality_rules(spark: SparkSession, sf_dir: str) -> DataFrame:
    docs = _table(spark, sf_dir, "documents").select("doc_id", "text")
    return quality.judge(docs).select("doc_id", "n_words", "word_chars", "n_symbols", "n_dup_lines", "n_repeat_words", "base_failed", "kept")


def op3_html_extraction(spark: SparkSession, sf_dir: str) -> DataFrame:
    return html_extract.extract_pages(_table(spark, sf_dir, "pages"))


def op4_chat_formatting(spark: SparkSession, sf_dir: str) -> DataFrame:
    rows = _table(spark, sf_dir, "conversations").select("conv_id", "turn", "role", "text")
    hard = spark.createDataFrame([(-7, 0, "user", CONFLICT), (-7, 1, "assistant", CONFLICT)], "conv_id long, turn long, role string, text string")
    return chat.read_back(chat.format_conversations(rows.unionByName(hard)))


def op5_benchmark_decontamination(spark: SparkSession, sf_dir: str) -> DataFrame:
    return decontaminate.leak_digest(_table(spark, sf_dir, "documents"), _table(spark, sf_dir, "benchmark"))


def op6_line_dedup(spark: SparkSession, sf_dir: str) -> DataFrame:
    return line_dedup.line_digest(_table(spark, sf_dir, "documents")).drop("keep_bitmap")


def op7_token_counts(spark: SparkSession, sf_dir: str) -> DataFrame:
    return token_counts.document_counts(_table(spark, sf_dir, "documents"), _tokenizer_assets.path("byte_bpe_multi_50k.tiktoken"), _tokenizer_assets.PATTERN, separator=50256)


def op8_byte_level_bpe(spark: SparkSession, sf_dir: str) -> DataFrame:
    return bpe.token_digest(_table(spark, sf_dir, "documents"), _tokenizer_assets.path("byte_bpe_50k.tiktoken"), _tokenizer_assets.PATTERN)


def op9_substring_dedup(spark: SparkSession, sf_dir: str) -> DataFrame:
    return substring_dedup.by_document(substring_dedup.shared_passages(_table(spark, sf_dir, "documents")))


def op10_token_store(spark: SparkSession, sf_dir: str) -> DataFrame:
    return token_store.round_trip(_table(spark, sf_dir, "documents"), _tokenizer_assets.path("word_bpe_49k.json"), end_id=2)


def queries() -> dict[str, Callable[[SparkSession, str], DataFrame]]:
    found = [op1_ngram_jaccard_join, op2_quality_rules, op3_html_extraction, op4_chat_formatting, op5_benchmark_decontamination, op6_line_dedup, op7_token_counts, op8_byte_level_bpe, op9_substring_dedup, op10_token_store]
    return {f.__name__: f for f in found}


_SPACE = r"[\x20\x09-\x0D]"
_LOWER = "translate({0}, 'ABCDEFGHIJKLMNOPQRSTUVWXYZ', 'abcdefghijklmnopqrstuvwxyz')"

OP1_SQL = rf"""
with recursive w as (select doc_id, list_filter(regexp_split_to_array({_LOWER.format("coalesce(text, '')")}, '{_SPACE}+'), lambda x: x <> '') as ws from documents),
s as (select distinct doc_id, g from (
        select doc_id, ws[i:i + 2] as g from (select doc_id, ws, unnest(range(1, len(ws) - 1)) as i from w where len(ws) >= 3)
        union all select doc_id, ws from w where len(ws) between 1 and 2)),
n as (select doc_id, count(*) as n from s group by doc_id),
o as (select a.doc_id as a, b.doc_id as b, count(*) as shared from s a join s b on a.g = b.g and a.doc_id <> b.doc_id group by all),
l as materialized (select a, b from o join n x on x.doc_id = a join n y on y.doc_id = b where 100 * shared >= 90 * (x.n + y.n - shared)),
r as (select doc_id as a, doc_id as b from documents union select r.a, l.b from r join l on r.b = l.a)
select d.doc_id, coalesce(n.n, 0)::bigint as n_shingles, c.m as component_id
from documents d left join n using (doc_id) join (select a, min(b) as m from r group by a) c on c.a = d.doc_id"""

OP4_SQL = rf"""
with c as (select conv_id, turn, coalesce(role, '') as role, coalesce(text, '') as text from conversations
           union all select * from (values (-7, 0, 'user', '{CONFLICT}'), (-7, 1, 'assistant', '{CONFLICT}'))),
e as (select *, regexp_replace(text, '(\\*(?:</turn>|### (?:User|Assistant|System|Tool):|### Role ))', '\\\1', 'g') as safe,
             case when role in ('user', 'assistant', 'system', 'tool') then length(role) + 5 else length(to_json(role)::varchar) + 10 end as head from c)
select conv_id, count(*)::bigint as n_turns, sha256(string_agg(role || chr(10) || text || chr(10), '' order by turn nulls first, role, text)) as turns_sha256,
       coalesce(sum(length(text)) filter (role = 'assistant'), 0)::bigint as loss_chars,
       sha256(coalesce(string_agg(text, '' order by turn nulls first, role, text) filter (role = 'assistant'), '')) as loss_sha256,
       sum(head + length(safe) + 10)::bigint as formatted_chars
from e group by conv_id"""

OP5_SQL = rf"""
with d as (select doc_id, list_filter(regexp_split_to_array({_LOWER.format("coalesce(text, '')")}, '[\x00-\x2F\x3A-\x60\x7B-\x7F]+'), lambda x: x <> '') as ws from documents),
b as (select item_id::varchar as item, list_filter(regexp_split_to_array({_LOWER.format("text")}, '[\x00-\x2F\x3A-\x60\x7B-\x7F]+'), lambda x: x <> '') as ws from benchmark where text is not null),
bw as (select distinct item, len(g) as m, array_to_string(g, ' ') as g from (
        select item, ws[i:i + least(10, len(ws)) - 1] as g from (select item, ws, unnest(range(1, len(ws) - least(10, len(ws)) + 2)) as i from b where len(ws) > 0))),
dw as (select doc_id, m, i, array_to_string(ws[i:i + m - 1], ' ') as g from (
        select doc_id, m, ws, unnest(range(1, len(ws) - m + 2)) as i from d, (select distinct m from bw) where len(ws) >= m)),
h as (select doc_id, item, dw.m, i from dw join bw on dw.m = bw.m and dw.g = bw.g),
hit as (select doc_id, count(*) as n from (select distinct doc_id, unnest(range(i, i + m)) as p from h) group by doc_id),
it as (select doc_id, count(*) as n, string_agg(item, ',' order by item) as items from (select distinct doc_id, item from h) group by doc_id)
select d.doc_id, len(ws)::bigint as n_words, coalesce(hit.n, 0)::bigint as n_hit, coalesce(it.n, 0)::bigint as n_items,
       sha256(coalesce(it.items, '')) as items_sha256, coalesce(hit.n, 0) > 0 as contaminated
from d left join hit using (doc_id) left join it using (doc_id)"""

OP6_SQL = rf"""
with l as (select doc_id, i, x, {_LOWER.format(f"regexp_replace(regexp_replace(x, '^{_SPACE}+', ''), '{_SPACE}+$', '')")} as k from (
        select doc_id, unnest(ls) as x, generate_subscripts(ls, 1) as i from (select doc_id, string_split(coalesce(text, ''), chr(10)) as ls from documents))),
f as (select k, max(doc_id) as last from l where length(k) >= 40 group by k having count(distinct doc_id) >= 5)
select doc_id, count(*)::bigint as n_lines, (count(*) filter (f.k is not null and doc_id <> f.last))::bigint as n_dropped,
       sha256(coalesce(string_agg(x, chr(10) order by i) filter (f.k is null or doc_id = f.last), '')) as kept_sha256
from l left join f on l.k = f.k group by doc_id"""


def oracle_sql() -> dict[str, str]:
    return {"op1_ngram_jaccard_join": OP1_SQL, "op2_quality_rules": quality.duckdb_sql(), "op4_chat_formatting": OP4_SQL, "op5_benchmark_decontamination": OP5_SQL, "op6_line_dedup": OP6_SQL}
