"""Quality rules: a threshold table compiled into one projection, all native functions.

`measure` adds the counts a text is judged by; `RULES` states bounds on ratios of them; `verdict` compiles a
table of such rules into one boolean expression. Nothing is shuffled and no user function runs.

Words are runs of characters other than 0x20 and 0x09-0x0D. Defined results: null text counts as text
without words (n_words 0, base_failed). Equal and tied rows are judged alike; an empty table gives an empty
result; other columns are left alone. The windows of n_repeat_words are compared by a 64-bit hash.
"""

from __future__ import annotations

from typing import NamedTuple

from pyspark.sql import Column, DataFrame
from pyspark.sql import functions as F

SPACE = r"[\x20\x09-\x0D]+"
SPACES = " \t\n\x0b\x0c\r"
SYMBOLS = "#*$%&|<>"
CAPITALS = "ABCDEFGHIJKLMNOPQRSTUVWXYZ"
WINDOW = 5
#: Frequent function words of English, French, German and Spanish.
STOP_WORDS = (
    *("the", "of", "and", "to", "a", "in", "is", "that", "it", "for", "on", "was", "with", "be", "as", "this", "by", "are", "at", "from"),
    *("de", "la", "le", "et", "les", "des", "en", "un", "du", "une", "que", "est", "pour", "qui", "dans", "au", "par", "sur", "pas", "avec"),
    *("der", "die", "und", "den", "von", "zu", "das", "mit", "sich", "auf", "für", "im", "ist", "nicht", "dem", "ein", "eine", "als"),
    *("el", "y", "los", "se", "del", "las", "por", "con", "no", "una", "para", "su", "al", "es", "lo"),
)


class Rule(NamedTuple):
    """lo * per <= 100 * measure <= hi * per, where the document has at least `since` words; None is no bound."""

    name: str
    measure: str
    per: str
    lo: int | None
    hi: int | None
    since: int = 0


RULES = (
    Rule("word_length", "word_chars", "n_words", 250, 1200),
    Rule("symbols", "n_symbols", "n_words", None, 10),
    Rule("exclamations", "n_exclamations", "n_words", None, 30),
    Rule("capitals", "n_capitals", "word_chars", None, 40),
    Rule("stop_words", "n_stop_words", "one", 200, None, 50),
    Rule("repeated_lines", "n_dup_lines", "n_lines", None, 50),
    Rule("line_length", "n_words", "n_lines", 100, None, 50),
)


def verdict(rules: tuple[Rule, ...] = RULES) -> Column:
    """True if every rule of the table holds."""
    good = F.lit(True)
    for r in rules:
        value, per = F.col(r.measure) * 100, F.lit(1) if r.per == "one" else F.col(r.per)
        holds = F.lit(True)
        if r.lo is not None:
            holds &= value >= per * r.lo
        if r.hi is not None:
            holds &= value <= per * r.hi
        good &= (F.col("n_words") < r.since) | holds if r.since else holds
    return good


def _removed(text: Column, characters: str) -> Column:
    return (F.length(text) - F.length(F.translate(text, characters, ""))).cast("long")


def _once(value: Column) -> Column:
    """The value, computed where it is named: the optimizer copies nothing that asks for a row's number into the filters and
    projections that use it, each of which would spell out anew what a measure is made of until the plan is past optimizing."""
    return F.when(F.monotonically_increasing_id() >= 0, value)


def measure(docs: DataFrame, text_col: str = "text") -> DataFrame:
    """docs with the measures as further columns; a column of the same name is replaced."""
    text = F.coalesce(F.col(text_col).cast("string"), F.lit(""))
    lines = F.filter(F.split(text, "\n", -1), lambda x: F.length(F.translate(x, SPACES, "")) > 0)
    first = docs.withColumns(
        {
            "_words": _once(F.array_remove(F.split(text, SPACE), "")),
            "_lines": _once(lines),
            "word_chars": F.length(F.translate(text, SPACES, "")).cast("long"),
            "n_symbols": _removed(text, SYMBOLS),
            "n_exclamations": _removed(text, "!"),
            "n_capitals": _removed(text, CAPITALS),
        }
    )
    n = F.size("_words")
    second = first.withColumns(
        {
            "n_words": n.cast("long"),
            "n_stop_words": F.size(F.array_intersect("_words", F.array(*map(F.lit, STOP_WORDS)))).cast("long"),
            "n_lines": F.size("_lines").cast("long"),
            "n_dup_lines": (F.size("_lines") - F.size(F.array_distinct("_lines"))).cast("long"),
            "_hashes": _once(F.when(n > WINDOW, F.transform(F.sequence(F.lit(0), F.greatest(n - WINDOW, F.lit(0))), lambda i: F.xxhash64(*(F.get("_words", i + k) for k in range(WINDOW))))).otherwise(F.array().cast("array<bigint>"))),
        }
    )
    # most texts repeat no window: only the others sort theirs
    ordered = F.when(F.size(F.array_distinct("_hashes")) < F.size("_hashes"), F.sort_array(F.transform("_hashes", lambda h, i: F.struct(h.alias("h"), i.alias("i"))))).otherwise(F.array().cast("array<struct<h:bigint,i:int>>"))
    third = second.withColumn("_ordered", _once(ordered))
    twice = F.filter("_ordered", lambda x, k: (x["h"] == F.get("_ordered", k - 1)["h"]).eqNullSafe(True) | (x["h"] == F.get("_ordered", k + 1)["h"]).eqNullSafe(True))
    fourth = third.withColumn("_starts", _once(F.sort_array(F.transform(twice, lambda x: x["i"]))))
    zero = F.struct(F.lit(0).alias("n"), F.lit(-WINDOW).alias("last"))
    covered = F.aggregate("_starts", zero, lambda a, p: F.struct((a["n"] + F.least(F.lit(WINDOW), p - a["last"])).alias("n"), p.alias("last")), lambda a: a["n"])
    return fourth.withColumn("n_repeat_words", _once(covered.cast("long"))).drop("_words", "_lines", "_hashes", "_ordered", "_starts")


def judge(docs: DataFrame, rules: tuple[Rule, ...] = RULES, text_col: str = "text") -> DataFrame:
    """docs with the measures, base_failed and kept."""
    base = (F.col("n_words") < 10) | (100 * F.col("n_repeat_words") > 20 * F.col("n_words"))
    return measure(docs, text_col).withColumn("base_failed", base).withColumn("kept", ~F.col("base_failed") & verdict(rules))


def keep_good(docs: DataFrame, rules: tuple[Rule, ...] = RULES) -> DataFrame:
    """The rows of docs that are kept, with their own columns."""
    return judge(docs.select(F.struct("*").alias("_row"), F.col("text")), rules).filter("kept").select("_row.*")


def duckdb_sql(rules: tuple[Rule, ...] = RULES, kept_only: bool = False) -> str:
    """The same judgement as DuckDB SQL over the view documents."""
    bounds = []
    for r in rules:
        per = "1" if r.per == "one" else r.per
        b = [f"100 * {r.measure} >= {r.lo} * {per}"] * (r.lo is not None) + [f"100 * {r.measure} <= {r.hi} * {per}"] * (r.hi is not None)
        bounds.append(f"({f'n_words < {r.since} or ' if r.since else ''}({' and '.join(b)}))")
    stop = ", ".join(f"'{w}'" for w in STOP_WORDS)
    space = r"[\x20\x09-\x0D]"
    return rf"""
    with t as (select doc_id, coalesce(text, '') as text from documents),
    w as (select doc_id, text, list_filter(regexp_split_to_array(text, '{space}+'), lambda x: x <> '') as ws,
                 list_filter(string_split(text, chr(10)), lambda x: regexp_replace(x, '{space}', '', 'g') <> '') as ls from t),
    g as (select doc_id, i, array_to_string(ws[i:i + 4], ' ') as win
          from (select doc_id, ws, unnest(range(1, len(ws) - 3)) as i from w where len(ws) >= 5)),
    d as (select doc_id, i from (select doc_id, i, count(*) over (partition by doc_id, win) as c from g) where c > 1),
    r as (select doc_id, count(*) as n from (select distinct doc_id, i + k as p from d, range(0, 5) as x(k)) group by doc_id),
    m as (select w.doc_id, len(ws)::bigint as n_words, length(regexp_replace(text, '{space}', '', 'g'))::bigint as word_chars,
                 length(regexp_replace(text, '[^#*$%&|<>]', '', 'g'))::bigint as n_symbols,
                 length(regexp_replace(text, '[^!]', '', 'g'))::bigint as n_exclamations,
                 length(regexp_replace(text, '[^A-Z]', '', 'g'))::bigint as n_capitals,
                 len(list_intersect(list_distinct(ws), [{stop}]))::bigint as n_stop_words,
                 len(ls)::bigint as n_lines, (len(ls) - len(list_distinct(ls)))::bigint as n_dup_lines,
                 coalesce(r.n, 0)::bigint as n_repeat_words from w left join r on w.doc_id = r.doc_id),
    j as (select *, (n_words < 10 or 100 * n_repeat_words > 20 * n_words) as base_failed, ({' and '.join(bounds)}) as good from m)
    select {'doc_id' if kept_only else 'doc_id, n_words, word_chars, n_symbols, n_dup_lines, n_repeat_words, base_failed, (not base_failed and good) as kept'}
    from j{' where not base_failed and good' if kept_only else ''}"""
