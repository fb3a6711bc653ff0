"""DuckDB SQL pieces for the oracle queries, generated from the same plans but with DuckDB's own lists and joins."""

from __future__ import annotations

from linkforge.functions.normalize import ALPHABETS, FIELDS, PROFILES, STRIDE
from linkforge.operators.perturb import COPY, DRAWS, LETTERS, MODULUS, OPS, steps
from linkforge.plans.bitlsh import Table
from linkforge.plans.rulelsh import BlockPlan
from linkforge.plans.rules import And, Not, Or, RecordWithin, Rule, Within
from linkforge.plans.sizing import WORD, P, SizePlan


def words_cte(table: str = "documents", id_col: str = "doc_id") -> str:
    return f"words as (select {id_col} as doc_id, list_filter(string_split(upper(trim(regexp_replace(text, '[^A-Za-z]+', ' ', 'g'))), ' '), lambda w: length(w) >= 5) as ws from {table})"


def records_cte(profile: str = "voter", name: str = "rec", words: str = "words") -> str:
    step, span, most = PROFILES[profile]
    f3 = f"ws[{step} * i + 7]" if profile == "voter" else "((1950 + (doc_id * 7 + i * 13) % 75)::bigint)::varchar"
    return (
        f"{name} as (select doc_id * {STRIDE} + i as id, ws[{step} * i + 1] as f0, ws[{step} * i + 2] as f1, substr(array_to_string(ws[{step} * i + 3:{step} * i + {2 + span}], '_'), 1, {most}) as f2, {f3} as f3, doc_id "
        f"from (select doc_id, ws, unnest(range(0, len(ws) // {step})) as i from {words} where len(ws) >= {step}))"
    )


def distinct_cte(name: str = "dist", source: str = "rec") -> str:
    return f"{name} as (select min(id) as id, f0, f1, f2, f3 from {source} group by f0, f1, f2, f3)"


def gram_list(col: str, alphabet: str = "AZ_", q: int = 2, pad: bool = False) -> str:
    letters = ALPHABETS[alphabet]
    s = f"(case when length(coalesce({col}, '')) > 0 then '_' || {col} || '_' else '' end)" if pad else f"coalesce({col}, '')"
    number = " + ".join(f"(strpos('{letters}', substr({s}, i + {k}, 1)) - 1) * {len(letters) ** (q - 1 - k)}" for k in range(q))
    return f"list_distinct(list_transform(range(1, length({s}) - {q} + 2), lambda i: ({number})::bigint))"


def position_list(plan: SizePlan, i: int) -> str:
    a = plan.attributes[i]
    return f"list_sort(list_distinct(list_transform({gram_list(a.name, plan.alphabet, plan.q, plan.pad)}, lambda x: (x * {a.hash_a} + {a.hash_b}) % {P} % {a.m} + {a.offset})))"


def vectors_cte(plan: SizePlan, source: str, name: str, keep: str = "id") -> str:
    joined = " || ".join(position_list(plan, i) for i in range(len(plan.attributes)))
    return pack_cte(joined, plan.words, source, name, keep)


def pack_cte(joined: str, words: int, source: str, name: str, keep: str = "id") -> str:
    packed = ", ".join(f"coalesce(list_sum(list_transform(list_filter(ps, lambda p: p // {WORD} = {w}), lambda p: 1::bigint << (p % {WORD})::int)), 0)::bigint as v{w}" for w in range(words))
    return f"{name} as materialized (select {keep}, {packed} from (select {keep}, {joined} as ps from {source}))"


def draw(name: str, salt: str | int = 0, id_: str = "id", seed: int = 0) -> str:
    a, b = DRAWS[name]
    return f"((({id_} % {MODULUS}) * {a} + {b + seed * 15487} + ({salt})::bigint * 7368787) % {MODULUS})"


def _edit(s: str, op: str, pos: str, letter: str) -> str:
    at = f"({pos} % greatest(length({s}), 1))"
    other = f"substr('{LETTERS}', ((strpos('{LETTERS}_', substr({s}, {at} + 1, 1)) + {letter} % 25) % 26 + 1)::int, 1)"
    any_ = f"substr('{LETTERS}', ({letter} % 26 + 1)::int, 1)"
    head = f"substr({s}, 1, {at})"
    return f"case {op} when 'sub' then {head} || {other} || substr({s}, {at} + 2) when 'ins' then {head} || {any_} || substr({s}, {at} + 1) else {head} || substr({s}, {at} + 2) end"


def pair_ctes(scheme: str = "PL", ops: tuple[str, ...] = OPS, source: str = "dist", seed: int = 0) -> str:
    """a, made, b and truth of make_pair() with one copy."""
    out = [f"a as (select id, f0, f1, f2, f3 from {source} where {draw('half')} % 2 = 0)", f"e0 as (select id as id_a, f0, f1, f2, f3, '' as ops, '' as attrs from a where {draw('chosen', seed=seed)} % 2 = 0)"]
    names = "[" + ", ".join(f"'{o}'" for o in ops) + "]"
    n = 0
    for attr, step in steps(scheme):
        op = f"{names}[({draw('op', step, 'id_a', seed)} % {len(ops)} + 1)::int]"
        which = str(attr) if attr is not None else f"({draw('attr', step, 'id_a', seed)} % 4)"
        fields = ", ".join(f"case when {which} = {i} then {_edit(f, op, draw('pos', step, 'id_a', seed), draw('letter', step, 'id_a', seed))} else {f} end as {f}" if attr is None or attr == i else f for i, f in enumerate(FIELDS))
        out.append(f"e{n + 1} as (select id_a, {fields}, ops || '{',' if n else ''}' || {op} as ops, attrs || '{',' if n else ''}' || {which} as attrs from e{n})")
        n += 1
    out.append(f"made as (select id_a, id_a + {COPY} as id, f0, f1, f2, f3, ops, attrs from e{n})")
    out.append(f"b as (select id, f0, f1, f2, f3 from made union all select id, f0, f1, f2, f3 from {source} where {draw('half')} % 2 = 1 and {draw('chosen', seed=seed)} % 2 = 0)")
    out.append(f"truth as (select id_a, id as id_b, '{scheme}' as scheme, ops, attrs from made)")
    return ",\n".join(out)


def masks_values(masks: list[Table]) -> str:
    n = len(masks[0].words)
    rows = ", ".join("(" + ", ".join(map(str, (t.s, t.l, *t.words))) + ")" for t in masks)
    return f"(select s::int as s, l::int as l, {', '.join(f'm{w}::bigint as m{w}' for w in range(n))} from (values {rows}) as x(s, l, {', '.join(f'm{w}' for w in range(n))}))"


def keys_cte(masks: list[Table], source: str, name: str) -> str:
    n = len(masks[0].words)
    return f"{name} as materialized (select s, l, {', '.join(f'v{w} & m{w} as k{w}' for w in range(n))}, v.* from {source} v, {masks_values(masks)} m)"


def raw_cte(masks: list[Table], va: str = "va", vb: str = "vb", name: str = "raw") -> str:
    n = len(masks[0].words)
    on = " and ".join(["x.s = y.s", "x.l = y.l", *(f"x.k{w} = y.k{w}" for w in range(n))])
    cols = ", ".join([*(f"x.v{w} as a{w}" for w in range(n)), *(f"y.v{w} as b{w}" for w in range(n))])
    return f"{keys_cte(masks, va, 'ka')},\n{keys_cte(masks, vb, 'kb')},\n{name} as (select x.s, x.l, x.id as id_a, y.id as id_b, {cols} from ka x join kb y on {on})"


def _shares(tables: tuple[Table, ...]) -> str:
    return "(" + " or ".join("(" + " and ".join(f"xor(a{w}, b{w}) & {m} = 0" for w, m in enumerate(t.words) if m) + ")" for t in tables) + ")"


def candidates_cte(block: BlockPlan, name: str = "cand") -> str:
    """Distinct pairs, with their vectors."""
    tables = block.tables()
    tests = [" or ".join(_shares(g) for g in group) for group in block.required] + [f"not {_shares(s)}" for s in block.forbidden]
    where = (" where " + " and ".join(f"({t})" for t in tests)) if tests else ""
    n = len(tables[0].words)
    cols = ", ".join([*(f"a{w}" for w in range(n)), *(f"b{w}" for w in range(n))])
    return f"{raw_cte(tables)},\n{name} as (select distinct id_a, id_b, {cols} from raw{where})"


def distance(plan: SizePlan, i: int | None = None) -> str:
    mask = plan.attribute_mask(i) if i is not None else None
    return "(" + " + ".join(f"bit_count(xor(a{w}, b{w}){'' if mask is None else f' & {mask[w]}'})::int" for w in range(plan.words) if mask is None or mask[w]) + ")"


def rule_sql(rule: Rule, plan: SizePlan) -> str:
    if isinstance(rule, Within):
        return f"({distance(plan, rule.attr)} <= {rule.theta})"
    if isinstance(rule, RecordWithin):
        return f"({distance(plan)} <= {rule.theta})"
    if isinstance(rule, Not):
        return f"(not {rule_sql(rule.part, plan)})"
    word = " and " if isinstance(rule, And) else " or "
    assert isinstance(rule, (And, Or))
    return "(" + word.join(rule_sql(p, plan) for p in rule.parts) + ")"


def with_(*ctes: str, recursive: bool = False) -> str:
    return f"with {'recursive ' if recursive else ''}" + ",\n".join(ctes) + "\n"


def pair_setup(plan: SizePlan, scheme: str = "PL", profile: str = "voter", ops: tuple[str, ...] = OPS) -> list[str]:
    """All CTEs from the documents to the vectors va and vb."""
    return [words_cte(), records_cte(profile), distinct_cte(), pair_ctes(scheme, ops), vectors_cte(plan, "a", "va"), vectors_cte(plan, "b", "vb")]
