"""q-grams of strings as sets of integers, and distances between such sets."""

from __future__ import annotations

from pyspark.sql import Column
from pyspark.sql import functions as F

from linkforge.functions.normalize import ALPHABETS


def _letters(alphabet: str) -> str:
    return ALPHABETS.get(alphabet, alphabet)


def gram_index(col: Column | str, q: int = 2, alphabet: str = "AZ") -> Column:
    """The gram's number: its letters are the digits, the first the highest, of a number to the base of the alphabet's size."""
    s, col = _letters(alphabet), F.col(col) if isinstance(col, str) else col
    total = F.lit(0).cast("long")
    for k in range(q):
        total = total * len(s) + F.position(F.substring(col, k + 1, 1), F.lit(s)) - 1
    return total.cast("long")


def index_gram(col: Column | str, q: int = 2, alphabet: str = "AZ") -> Column:
    """The gram of a number; the inverse of gram_index."""
    s, col = _letters(alphabet), F.col(col) if isinstance(col, str) else col
    digit = lambda k: F.substring(F.lit(s), (F.floor(col / len(s) ** k) % len(s)).cast("int") + 1, F.lit(1))
    return F.concat(*(digit(k) for k in reversed(range(q))))


def gram_set(col: Column | str, q: int = 2, alphabet: str = "AZ", pad: bool = False) -> Column:
    """The distinct gram numbers of a string; null or shorter than q: empty. With pad, _ is put at both ends."""
    s = F.coalesce(F.col(col) if isinstance(col, str) else col, F.lit(""))
    if pad:
        s = F.when(F.length(s) > 0, F.concat(F.lit("_"), s, F.lit("_"))).otherwise(s)
    n = F.length(s) - (q - 1)
    grams = F.transform(F.sequence(F.lit(1), F.greatest(n, F.lit(1))), lambda i: gram_index(F.substring(s, i, F.lit(q)), q, alphabet))
    return F.when(n >= 1, F.array_distinct(grams)).otherwise(F.array().cast("array<bigint>"))


def sparse_distance(a: Column, b: Column) -> Column:
    """Hamming distance of the full-length vectors that two gram sets stand for."""
    return F.size(F.array_except(a, b)) + F.size(F.array_except(b, a))


def jaccard_distance(a: Column, b: Column) -> Column:
    """1 - |a and b| / |a or b|; two empty sets are at distance 0."""
    union = F.size(F.array_union(a, b))
    return F.when(union == 0, 0.0).otherwise(1 - F.size(F.array_intersect(a, b)) / union)


def record_grams(sets: list[Column], q: int = 2, alphabet: str = "AZ_") -> Column:
    """One set of all fields' grams, each field's numbers moved up by the length of the vectors before it."""
    size = len(_letters(alphabet)) ** q
    def moved(s: Column, by: int) -> Column:
        return F.transform(s, lambda x: x + by)

    return F.concat(*(moved(s, k * size) for k, s in enumerate(sets)))


def alpha(op: str, q: int = 2) -> int:
    """The most positions one edit changes: 2q by a substitution, 2q - 1 by an insertion or deletion."""
    return {"sub": 2 * q, "ins": 2 * q - 1, "del": 2 * q - 1}[op]


def threshold_for(ops: dict[str, int], q: int = 2) -> int:
    """The vector distance that so many edits of each kind cannot exceed."""
    return sum(alpha(op, q) * n for op, n in ops.items())
