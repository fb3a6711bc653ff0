"""The error generator: B is made of A with known typing errors, by arithmetic on ids, so that any engine can repeat it."""

from __future__ import annotations

from pyspark.sql import Column, DataFrame
from pyspark.sql import functions as F

from linkforge.functions.normalize import FIELDS

#: The modulus and the multipliers of the draws.
MODULUS = 1000003
DRAWS = {"half": (7919, 104729), "chosen": (15485863, 32452843), "attr": (6700417, 49979687), "op": (122949823, 86028121), "pos": (179424673, 67867967), "letter": (160481183, 141650939)}
LETTERS = "ABCDEFGHIJKLMNOPQRSTUVWXYZ"
#: Added to an id for each copy; ids of A are below it, which is checked.
COPY = 10**18
SCHEMES = ("PL", "PH")
OPS = ("sub", "ins", "del")


def draw(name: str, id_: Column, salt: int | Column = 0, seed: int = 0) -> Column:
    """A number below MODULUS; each seed gives others."""
    a, b = DRAWS[name]
    return ((id_ % MODULUS) * a + b + seed * 15487 + (F.lit(salt) if isinstance(salt, int) else salt) * 7368787) % MODULUS


def one_edit(s: Column, op: Column, pos: Column, letter: Column) -> Column:
    """One substitution, insertion or deletion at pos modulo the length; a substitute differs from what it replaces."""
    at = (pos % F.greatest(F.length(s), F.lit(1))).cast("int")
    old = F.position(F.substring(s, at + 1, F.lit(1)), F.lit(LETTERS + "_")) - 1
    other = F.substring(F.lit(LETTERS), ((old + 1 + letter % 25) % 26 + 1).cast("int"), F.lit(1))
    any_ = F.substring(F.lit(LETTERS), (letter % 26 + 1).cast("int"), F.lit(1))
    head, rest = F.substring(s, F.lit(1), at), lambda skip: F.substring(s, at + 1 + skip, F.length(s))
    return F.when(op == "sub", F.concat(head, other, rest(1))).when(op == "ins", F.concat(head, any_, rest(0))).otherwise(F.concat(head, rest(1)))


def split_halves(records: DataFrame) -> tuple[DataFrame, DataFrame]:
    """(A, the pool of records that are not in A)."""
    half = draw("half", F.col("id")) % 2
    return records.filter(half == 0), records.filter(half == 1)


def steps(scheme: str) -> list[tuple[int | None, int]]:
    """(attribute or None for a drawn one, step) of each edit."""
    return [(None, 0)] if scheme == "PL" else [(0, 0), (1, 1), (2, 2), (2, 3)]


def perturbed(a: DataFrame, scheme: str = "PL", copies: int = 1, ops: tuple[str, ...] = OPS, seed: int = 0) -> DataFrame:
    """(id_a, id, f0.., ops, attrs): the chosen half of A, each with `copies` perturbed records."""
    if not 1 <= copies <= 8:
        raise ValueError("1 to 8 copies: more would pass the largest id")
    chosen = a.filter(draw("chosen", F.col("id"), seed=seed) % 2 == 0)
    out = chosen.select(F.col("id").alias("id_a"), F.explode(F.sequence(F.lit(0), F.lit(copies - 1))).alias("copy"), *FIELDS)
    names = F.array(*map(F.lit, ops))
    done_ops, done_attrs = [], []
    for attr, step in steps(scheme):
        salt = F.col("copy") * 17 + step
        op = F.get(names, (draw("op", F.col("id_a"), salt, seed) % len(ops)).cast("int"))
        which = F.lit(attr) if attr is not None else (draw("attr", F.col("id_a"), salt, seed) % 4).cast("int")
        done_ops.append(op)
        done_attrs.append(which)
        new = {f: one_edit(F.col(f), op, draw("pos", F.col("id_a"), salt, seed), draw("letter", F.col("id_a"), salt, seed)) for f in FIELDS}
        out = out.withColumns({f: F.when(which == i, new[f]).otherwise(F.col(f)) for i, f in enumerate(FIELDS) if attr is None or attr == i})
    own = F.when(F.abs("id_a") < COPY, F.col("id_a")).otherwise(F.raise_error(F.lit("an id is too large for copies")).cast("long"))
    return out.select("id_a", (own + (F.col("copy") + 1) * F.lit(COPY)).alias("id"), *FIELDS, F.array(*done_ops).alias("ops"), F.array(*done_attrs).alias("attrs"))


def make_pair(records: DataFrame, scheme: str = "PL", copies: int = 1, ops: tuple[str, ...] = OPS, seed: int = 0) -> tuple[DataFrame, DataFrame, DataFrame]:
    """(A, B, truth) of a duplicate-free set: B holds perturbed records of half of A and about as many others."""
    a, pool = split_halves(records)
    made = perturbed(a, scheme, copies, ops, seed)
    filler = pool.filter(draw("chosen", F.col("id"), seed=seed) % 2 == 0).select("id", *FIELDS)
    truth = made.select("id_a", F.col("id").alias("id_b"), F.lit(scheme).alias("scheme"), "ops", "attrs")
    return a.select("id", *FIELDS), made.select("id", *FIELDS).unionByName(filler), truth
