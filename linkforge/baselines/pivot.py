"""Strings as points: axes through far-apart pivot strings, and p-stable blocking of the points."""

from __future__ import annotations

import math
import random
from collections.abc import Iterator
from typing import NamedTuple

import numpy as np
import pyarrow as pa
import pyarrow.compute as pc
from pyspark.sql import Column, DataFrame
from pyspark.sql import functions as F

from linkforge.functions.normalize import FIELDS
from linkforge.session import materialize

#: Axes a field, base hashes, tables and thresholds of the two schemes, and the bucket width.
D, K, TABLES, WIDTH = 20, 5, {"PL": 29, "PH": 194}, 8.79
#: Axes after which distances to their pivots are written.
KEEP = 4
THETA = {"PL": (4.5, 4.5, 4.5, 4.5), "PH": (4.5, 4.5, 7.7)}


def collision_prob(distance: float, width: float = WIDTH) -> float:
    """The chance that two points at this distance share a p-stable bucket."""
    t = width / distance
    phi = 0.5 * (1 + math.erf(-t / math.sqrt(2)))
    return 1 - 2 * phi - 2 / (math.sqrt(2 * math.pi) * t) * (1 - math.exp(-t * t / 2))


class Axis(NamedTuple):
    """Two pivot strings with their coordinates on the axes before, and their squared distance beyond those."""

    p: str
    at: list[float]
    q: str
    far: list[float]
    dist: float


def edit_distance(s: str, t: str) -> int:
    row = list(range(len(t) + 1))
    for i, c in enumerate(s, 1):
        last, row[0] = row[0], i
        for j, e in enumerate(t, 1):
            last, row[j] = row[j], min(row[j] + 1, row[j - 1] + 1, last + (c != e))
    return row[-1]


def point(value: str, found: list[Axis]) -> list[float]:
    """The point of a string, one coordinate an axis, from its distances to the axis's pivots: of one, on the driver."""
    out: list[float] = []
    for x in found:
        near, far = (max(edit_distance(value, s) ** 2 - sum((u - v) * (u - v) for u, v in zip(out, at, strict=True)), 0.0) for s, at in ((x.p, x.at), (x.q, x.far)))
        out.append((near + x.dist - far) / (2 * math.sqrt(x.dist)))
    return out


class _Texts:
    """Strings of a batch as code points, the longest first, in slices of bounded size: rows, lengths, and a matrix of places in the
    alphabet, a row a character."""

    def __init__(self, values: pa.Array):
        raw, sizes = values.cast(pa.binary()), pc.utf8_length(values).to_numpy().astype(np.int64)
        offsets = np.frombuffer(raw.buffers()[1], np.int32)[raw.offset : raw.offset + len(raw) + 1] if len(raw) else np.zeros(1, np.int32)
        codes = np.frombuffer(raw.buffers()[2] or b"", np.uint8)[offsets[0] : offsets[-1]]
        if len(codes) == sizes.sum():
            self.alphabet = np.arange(128, dtype=np.uint32)
        else:
            self.alphabet, codes = np.unique(np.frombuffer("".join(values.to_pylist()).encode("utf-32-le"), "<u4"), return_inverse=True)
        starts, order, at = np.cumsum(sizes) - sizes, np.argsort(-sizes, kind="stable"), 0
        self.n, self.slices = len(sizes), []
        while at < len(order):
            longest = int(sizes[order[at]])
            rows = order[at : at + max(1, min(16_384, 1_000_000 // max(longest, 1)))]
            places = np.minimum(starts[rows] + np.arange(longest)[:, None], len(codes) - 1)
            self.slices.append((rows, sizes[rows], codes[places].astype(np.intp) if longest else places))
            at += len(rows)

    def distances(self, pivot: str) -> np.ndarray:
        """The edit distance of each string to the pivot: a column of the table a step, held as the bits of its rises and falls."""
        out, m = np.zeros(self.n), len(pivot)
        word, size = (np.uint32, 32) if m <= 32 else (np.uint64, 64)
        blocks = max(1, -(-m // size))
        is_at = np.zeros((blocks, len(self.alphabet)), word)
        for i, c in enumerate(map(ord, pivot)):
            if (x := np.searchsorted(self.alphabet, c)) < len(self.alphabet) and self.alphabet[x] == c:
                is_at[i // size, x] |= word(1 << i % size)
        one, top = word(1), word(size - 1)
        for rows, lengths, places in self.slices:
            up, down = np.full((blocks, len(rows)), ~word(0)), np.zeros((blocks, len(rows)), word)
            for place, k in zip(places, np.searchsorted(-lengths, -np.arange(len(places)), "left"), strict=True):  # k strings are longer than this
                rise, fall = one, word(0)
                for b in range(blocks):
                    u, d, same = up[b, :k], down[b, :k], is_at[b].take(place[:k], mode="clip")
                    turn = same | d
                    if b:
                        same |= fall
                    level = same & u
                    level += u
                    level ^= u
                    level |= same
                    right_up = level | u
                    np.invert(right_up, out=right_up)
                    right_up |= d
                    level &= u  # now where the row falls
                    out_rise, out_fall = (right_up >> top, level >> top) if b + 1 < blocks else (None, None)
                    right_up <<= one
                    right_up |= rise
                    level <<= one
                    level |= fall
                    np.bitwise_and(right_up, turn, out=d)
                    right_up |= turn
                    np.invert(right_up, out=right_up)
                    np.bitwise_or(right_up, level, out=u)
                    rise, fall = out_rise, out_fall
            whole = is_at[:, :1] * word(0)
            for i in range(m):
                whole[i // size, 0] |= word(1 << i % size)
            out[rows] = lengths + np.bitwise_count(up & whole).sum(axis=0, dtype=np.int64) - np.bitwise_count(down & whole).sum(axis=0, dtype=np.int64)
        return out


def _residuals(own: np.ndarray, x: np.ndarray, at: list[float]) -> np.ndarray:
    """Squared edit distances to a pivot less what the axes so far account for; x has a row an axis."""
    done = np.zeros(len(own))
    for u, v in zip(x, at, strict=True):
        done += (u - v) * (u - v)
    return np.maximum(own * own - done, 0.0)


def _points(texts: _Texts, found: list[Axis], known: np.ndarray) -> tuple[np.ndarray, np.ndarray]:
    """(coordinates, distances) of strings, a row an axis and two rows an axis: known are the distances to the first axes' pivots."""
    x, own = np.zeros((len(found), texts.n)), np.zeros((2 * len(found), texts.n))
    own[: len(known)] = known
    for k, a in enumerate(found):
        if 2 * k >= len(known):
            own[2 * k], own[2 * k + 1] = texts.distances(a.p), texts.distances(a.q)
        near, far = _residuals(own[2 * k], x[:k], a.at), _residuals(own[2 * k + 1], x[:k], a.far)
        x[k] = (near + a.dist - far) / (2 * math.sqrt(a.dist))
    return x, own


def _by_field(batch: pa.RecordBatch, kind: str) -> Iterator[tuple[int, pa.Array, _Texts, np.ndarray]]:
    """(field, strings, their texts, known distances a row a pivot) of a batch of (f, s, d)."""
    fields = batch.column(0).to_numpy()
    for f in np.unique(fields).tolist():
        own = fields == f
        values, known = (batch if own.all() else batch.filter(pa.array(own))).columns[1:]
        offsets = np.frombuffer(known.buffers()[1], np.int32)[known.offset : known.offset + len(known) + 1]
        raw = np.frombuffer(known.buffers()[2] or b"", np.uint8)[offsets[0] : offsets[-1]].view(kind)
        yield f, values, _Texts(values), raw.reshape(len(values), -1).T


def axes(strings: DataFrame, d: int = D, scans: int = 2) -> dict[str, list[Axis]]:
    """The axes of every column of strings. Each pivot is the string farthest from the last one, found by a scan of the distinct strings,
    which looks for all columns at once and returns a row a column from each task to the driver."""
    columns = strings.columns
    every = strings.select(F.explode(F.array(*(F.struct(F.lit(i).alias("f"), F.col(c).alias("s")) for i, c in enumerate(columns)))).alias("x")).select("x.*").filter("s is not null")
    spark = strings.sparkSession
    files = max(int(spark.conf.get("spark.sql.shuffle.partitions")), 3 * spark.sparkContext.defaultParallelism)  # strings are short and scans are work
    frame = materialize(every.repartition(files, "f", "s").distinct().withColumn("d", F.lit(b"")).sortWithinPartitions("f"), "strings", free=True)
    found: list[list[Axis]] = [[] for _ in columns]
    first = frame.groupBy("f").agg(F.min("s").alias("s"), F.max(F.length("s")).alias("n")).collect()
    start = {r["f"]: r["s"] for r in first}
    kind = "<u1" if max((r["n"] for r in first), default=0) < 256 else "<u4"  # of a distance, which is no larger than the longest string
    going = set(start)

    def extended(batches: Iterator[pa.RecordBatch]) -> Iterator[pa.RecordBatch]:
        for batch in batches:
            for f, values, texts, known in _by_field(batch, kind):
                own = np.ascontiguousarray(_points(texts, found[f], known)[1].T.astype(kind))
                yield pa.record_batch([pa.array(np.full(texts.n, f, np.int32)), values, pa.array(map(bytes, own), pa.binary(), size=texts.n)], names=["f", "s", "d"])

    for k in range(d):
        if k and k % KEEP == 0 and going:  # distances so far are written, so that a scan computes those of the last few axes only
            frame = materialize(frame.filter(F.col("f").isin(*going)).mapInArrow(extended, frame.schema), "strings")
        here: dict[int, tuple[str, str, float]] = {f: (start[f], start[f], 0.0) for f in going}
        for _ in range(scans):
            at = {f: (last, point(last, found[f])) for f, (_, last, _) in here.items()}

            def farthest(batches: Iterator[pa.RecordBatch], at: dict = at) -> Iterator[pa.RecordBatch]:
                best: dict[int, tuple[float, str]] = {}
                for batch in batches:
                    for f, values, texts, known in _by_field(batch, kind):
                        if f in at:
                            r = _residuals(texts.distances(at[f][0]), _points(texts, found[f], known)[0], at[f][1])
                            if (top := float(r.max())) >= best.get(f, (0.0,))[0]:  # residuals are not negative
                                best[f] = max(best.get(f, (0.0, "")), (top, max(values.take(pa.array(np.flatnonzero(r == top))).to_pylist())))
                if best:
                    yield pa.record_batch([pa.array(list(best), pa.int32()), *(pa.array(list(x)) for x in zip(*best.values(), strict=True))], names=["f", "r", "value"])

            best: dict[int, tuple[float, str]] = {}  # of all tasks, a row a column from each
            for row in frame.mapInArrow(farthest, "f int, r double, value string").collect() if at else []:
                best[row["f"]] = max(best.get(row["f"], (0.0, "")), (row["r"], row["value"]))
            here = {f: (here[f][1], value, r) for f, (r, value) in best.items()}
        for f in sorted(going):
            p, q, dist = here[f]
            if dist <= 0:
                going = going - {f}
            else:
                found[f].append(Axis(p, point(p, found[f]), q, point(q, found[f]), dist))
    return dict(zip(columns, found, strict=True))


def embed(a: DataFrame, b: DataFrame, d: int = D, fields=FIELDS, scans: int = 2) -> tuple[DataFrame, DataFrame]:
    """(id, x0, x1..): a point a field, the axes drawn from both sets; a null field is the point of the empty string."""
    found = list(axes(a.select(*fields).unionByName(b.select(*fields)), d, scans).values())

    def run(batches: Iterator[pa.RecordBatch]) -> Iterator[pa.RecordBatch]:
        for batch in batches:
            out = [batch.column(0)]
            for i, own in enumerate(found):
                x = _points(_Texts(batch.column(i + 1)), own, np.zeros((0, batch.num_rows)))[0]
                out.append(pa.ListArray.from_arrays(pa.array(np.arange(batch.num_rows + 1, dtype=np.int32) * len(own)), pa.array(np.ascontiguousarray(x.T).reshape(-1))))
            yield pa.record_batch(out, names=["id", *(f"x{i}" for i in range(len(found)))])

    def points(df: DataFrame) -> DataFrame:
        schema = ", ".join([f"id {df.schema['id'].dataType.simpleString()}", *(f"x{i} array<double>" for i in range(len(found)))])
        return df.select("id", *(F.coalesce(F.col(f), F.lit("")).alias(f) for f in fields)).mapInArrow(run, schema)

    return points(a), points(b)


def directions(dim: int, k: int = K, tables: int = 29, width: float = WIDTH, seed: int = 61) -> tuple[list[list[float]], list[float]]:
    """k directions and shifts a table."""
    rng = random.Random(seed)
    drawn = [([round(rng.gauss(0, 1), 9) for _ in range(dim)], round(rng.uniform(0, width), 9)) for _ in range(k * tables)]
    return [x for x, _ in drawn], [s for _, s in drawn]


def euclid_keys(points: DataFrame, col: str, dim: int, k: int = K, tables: int = 29, width: float = WIDTH, seed: int = 61, part: slice = slice(None), keep: bool = False) -> DataFrame:
    """(id, l, key): k buckets of random projections a table, 4 bytes each in the key. All projections of a batch are one matrix product.
    part: of these tables only; keep: each row with its point x."""
    vectors, shifts = (np.array(x) for x in directions(dim, k, tables, width, seed))
    numbers = np.arange(tables, dtype=np.int32)[part]
    of = slice(numbers[0] * k, (numbers[-1] + 1) * k)
    vectors, shifts = vectors[of], shifts[of]

    def run(batches: Iterator[pa.RecordBatch]) -> Iterator[pa.RecordBatch]:
        for batch in batches:
            for at in range(0, batch.num_rows, 2048):
                part = batch.slice(at, 2048)
                x = part.column(1).flatten().to_numpy(zero_copy_only=False).reshape(part.num_rows, dim)
                bins = np.floor((np.nan_to_num(x) @ vectors.T + shifts) / width).astype("<i4")
                keys = np.ascontiguousarray(bins).reshape(-1, k).view(f"S{4 * k}")  # a view of fixed width: k * 4 bytes a key
                raw = keys.tobytes()
                offsets = np.arange(0, len(raw) + 1, 4 * k, dtype=np.int32)
                key = pa.Array.from_buffers(pa.binary(), len(offsets) - 1, [None, pa.py_buffer(offsets), pa.py_buffer(raw)])
                ids = np.repeat(part.column(0).to_numpy(), len(numbers))
                cols = {"id": pa.array(ids), "l": pa.array(np.tile(numbers, part.num_rows)), "key": key}
                if keep:
                    flat = np.repeat(x, len(numbers), axis=0).reshape(-1)
                    cols["x"] = pa.ListArray.from_arrays(pa.array(np.arange(0, len(flat) + 1, dim, dtype=np.int32)), pa.array(flat))
                yield pa.record_batch(list(cols.values()), names=list(cols))

    return points.select(F.col("id").cast("long").alias("id"), F.col(col).cast("array<double>").alias("x")).filter("id is not null").filter(F.size("x") == dim).mapInArrow(run, "id long, l int, key binary" + (", x array<double>" if keep else ""))


def euclid_distance(x: Column, y: Column) -> Column:
    return F.sqrt(F.aggregate(F.zip_with(x, y, lambda p, q: (p - q) * (p - q)), F.lit(0.0).cast("double"), lambda s, v: s + v))


def link(a: DataFrame, b: DataFrame, scheme: str = "PL", d: int = D, k: int = K, tables: int | None = None, scans: int = 2) -> tuple[DataFrame, DataFrame]:
    """(matched pairs, candidate pairs)."""
    pa_, pb = embed(a, b, d, FIELDS, scans)
    joint = F.concat(*(F.col(f"x{i}") for i in range(len(FIELDS))))
    left, right = materialize(pa_.withColumn("x", joint), "points"), materialize(pb.withColumn("x", joint), "points")
    one = left.select(F.size("x").alias("n")).first()
    dim, n = (one["n"] if one else 1), tables or TABLES[scheme]
    keys = lambda df, name: euclid_keys(df, "x", dim, k, n).withColumnRenamed("id", name)
    cand = materialize(keys(left, "id_a").join(keys(right, "id_b"), ["l", "key"]).select("id_a", "id_b").distinct(), "candidates")
    xs = [f"x{i}" for i in range(len(FIELDS))]
    both = cand.join(left.select(F.col("id").alias("id_a"), *(F.col(x).alias(f"a_{x}") for x in xs)), "id_a").join(right.select(F.col("id").alias("id_b"), *(F.col(x).alias(f"b_{x}") for x in xs)), "id_b")
    near = F.lit(True)
    for i, t in enumerate(THETA[scheme]):
        near &= euclid_distance(F.col(f"a_x{i}"), F.col(f"b_x{i}")) <= t
    return both.filter(near).select("id_a", "id_b"), cand


#: Tables that near_pairs takes at a time.
WAVE = 4


def _near(theta: float):
    """Pairs within theta of the rows (l, key, p, q, block, id, x) of a tile: of one block if p = q, else of two."""

    def run(table: pa.Table) -> pa.Table:
        ids, block = table["id"].to_numpy(), table["block"].to_numpy()
        x = table["x"].combine_chunks().flatten().to_numpy(zero_copy_only=False).reshape(len(ids), -1)
        one = table["p"][0].as_py() == table["q"][0].as_py()
        left, right = (np.arange(len(ids)),) * 2 if one else (np.flatnonzero(block == block.min()), np.flatnonzero(block != block.min()))
        norm = (x * x).sum(axis=1)
        room = norm[left][:, None] + norm[right][None, :]
        i, j = np.nonzero(room - 2 * (x[left] @ x[right].T) <= theta * theta + 1e-9 * (1 + room))  # a little more than those within theta
        i, j = left[i], right[j]
        i, j = (z[ids[i] < ids[j]] for z in (i, j)) if one else (np.where(ids[i] < ids[j], i, j), np.where(ids[i] < ids[j], j, i))
        out = []
        for k in range(0, len(i), 50_000):
            gap = x[i[k : k + 50_000]] - x[j[k : k + 50_000]]
            out.append(np.sqrt((gap * gap).sum(axis=1)))
        distance = np.concatenate([*out, np.zeros(0)])
        good = (distance <= theta) & (ids[i] < ids[j])
        return pa.table({"id_a": ids[i[good]], "id_b": ids[j[good]], "distance": distance[good]})

    return run


def near_pairs(points: DataFrame, col: str, dim: int, theta: float, k: int = K, tables: int = 29, seed: int = 61, group: int = 2_048) -> DataFrame:
    """(id_a, id_b, distance) of points within theta that share a bucket, the smaller id first; buckets are as wide for theta as the
    published ones for theirs. A few tables are taken at a time, whose rows carry their points: pairs are compared where they meet, and only
    those within theta leave a bucket. A bucket of more than `group` points is cut into blocks, and every two blocks are a tile of their own."""
    out = None
    for at in range(0, tables, WAVE):
        rows, alone = (euclid_keys(points, col, dim, k, tables, WIDTH * theta / THETA["PL"][0], seed, slice(at, at + WAVE), keep) for keep in (True, False))
        large = materialize(alone.groupBy("l", "key").agg(F.count(F.lit(1)).alias("n")).filter(F.col("n") > group), "large", free=True)
        blocks = F.coalesce(F.ceil(F.col("n") / group), F.lit(1)).cast("int")
        dealt = rows.join(F.broadcast(large), ["l", "key"], "left").withColumn("blocks", blocks).withColumn("block", F.pmod(F.xxhash64("id"), "blocks").cast("int"))
        tiled = dealt.withColumn("o", F.explode(F.sequence(F.lit(0), F.col("blocks") - 1)))
        tiled = tiled.select("l", "key", F.least("block", "o").alias("p"), F.greatest("block", "o").alias("q"), "block", "id", "x")
        one = materialize(tiled.groupBy("l", "key", "p", "q").applyInArrow(_near(theta), "id_a long, id_b long, distance double").distinct(), "near", free=True)
        out = one if out is None else out.unionByName(one)
    return out.distinct()
