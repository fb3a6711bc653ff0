"""N-gram Jaccard join: blocked sparse matrix products of documents by word n-grams.

Two documents link when 100 * |intersection| >= percent * |union| of their sets of n-word shingles; a
document's component is the set of documents reachable by links. The plan:

1. One scan hashes every text's shingle set (vectorised, by bytes) into a size, a 128-bit fingerprint and a
   fixed-size table of shingle counts (SKETCH buckets, whatever the corpus).
2. Equal fingerprints are one class; its smallest doc_id stands for it. Copies are never paired.
3. Sets that link differ in at most d = (100 - percent) * size / percent shingles (the size-derived bound, size
   being the smaller set's). A set is cut into m > d parts by hash range, so two that link have equal parts, at
   least m - d of them. Parts are ranked by how many rare shingles they hold; a set sends the hashes of its
   d + 1 best parts, and the best part that two linked sets have in common is among them for both, whatever the
   rest. Only these hashes are shuffled: within a task, and then within a hash's partition, every holder gets an
   edge to the smallest holder. Components of the edges are neighbourhoods: no link leaves one.
4. A neighbourhood is cut into blocks of bounded size by set-size band and hash. Two bands link only if
   they are equal or adjacent (again the size bound), so only those block pairs become tiles.
5. A tile task multiplies the two blocks' incidence matrices: overlaps are counted column by column, rare
   columns as index pairs, common ones as a dense product, and pairs below the bound
   ceil(percent * (|x| + |y|) / (100 + percent)) are discarded. It returns one edge a document to the
   smallest linked one of the tile, not the pairs.
6. Components of those edges are the result.

Defined results: text that is null or has no word: empty set, linked with nothing. Fewer than n words: the
whole sequence is the one shingle. A null doc_id gets its own size and a null component_id, and links with
nothing. Rows that share a doc_id are one document: each has its own size, all the component that any of them reaches.
Equal rows give equal rows. An empty table gives an empty result; other columns are not read.
"""

from __future__ import annotations

import zlib
from collections.abc import Iterator

import numpy as np
import pyarrow as pa
from pyspark.sql import DataFrame
from pyspark.sql import functions as F

from linkforge.llm import textvec
from linkforge.operators.components import connected_components
from linkforge.session import materialize

#: Buckets of the shingle counts: fixed, so what is broadcast (4 bytes each) doesn't grow with the corpus.
SKETCH = 1 << 20
#: Counters in a row of the table while it is summed.
PIECE = 1 << 14
#: The most documents and shingles in one block of a tile.
BLOCK_DOCS, BLOCK_SHINGLES = 256, 1 << 19


#: At most so many groups count as hot, and only if they have so many rows.
HOT_KEYS, HOT_ROWS = 2000, 1000


def _scan(n: int):
    def scan(batches: Iterator[pa.RecordBatch]) -> Iterator[pa.RecordBatch]:
        counts = np.zeros(SKETCH, dtype=np.int64)
        for batch in batches:
            size, fp1, fp2 = [], [], []
            for _, u in textvec.text_shingle_sets(batch.column(1), n):
                size.append(len(u))
                fp1.append(textvec.mix(u, 1).sum(dtype=np.uint64))
                fp2.append(textvec.mix(u, 2).sum(dtype=np.uint64))
                if len(u):
                    np.add.at(counts, (u & np.uint64(SKETCH - 1)).astype(np.int64), 1)
            yield pa.record_batch([pa.array(np.zeros(len(size), np.int8)), batch.column(0), pa.array(size, pa.int64()), pa.array(np.array(fp1, np.uint64).view(np.int64)), pa.array(np.array(fp2, np.uint64).view(np.int64)), pa.nulls(len(size), pa.binary())], names=["kind", "doc_id", "n", "fp1", "fp2", "counts"])
        for k in range(0, SKETCH, PIECE):
            part = counts[k : k + PIECE]
            if part.any():
                yield pa.record_batch([pa.array([1], pa.int8()), pa.array([k // PIECE]), pa.array([0]), pa.array([0]), pa.array([0]), pa.array([zlib.compress(part.tobytes(), 1)], pa.binary())], names=["kind", "doc_id", "n", "fp1", "fp2", "counts"])

    return scan


def _sum_counts(batches: Iterator[pa.RecordBatch]) -> Iterator[pa.RecordBatch]:
    totals: dict[int, np.ndarray] = {}
    for batch in batches:
        for k, packed in zip(batch.column(0).to_pylist(), batch.column(1).to_pylist(), strict=True):
            part = np.frombuffer(zlib.decompress(packed), np.int64)
            totals[k] = totals[k] + part if k in totals else part
    yield pa.record_batch([pa.array(list(totals), pa.int64()), pa.array([zlib.compress(x.tobytes(), 1) for x in totals.values()], pa.binary())], names=["k", "counts"])


def n_parts(size: int, percent: int) -> int:
    """How many parts a set of this size is cut into: a power of two, twice the parts that are sent or more."""
    return 1 << (2 * ((100 - percent) * size // percent + 1) - 1).bit_length()


def part_hashes(u: np.ndarray, weights: np.ndarray, percent: int) -> np.ndarray:
    """The hashes of the parts that a sorted set sends."""
    size = len(u)
    d = (100 - percent) * size // percent
    mixed = textvec.mix(u, 5)
    out = []
    # the larger of two sets decides the number of parts: the smaller sends for its own and for the next, if in reach
    for m in {n_parts(size, percent), n_parts(100 * size // percent, percent)}:
        part = u >> np.uint64(65 - m.bit_length()) if m > 1 else np.zeros(size, np.uint64)
        first = np.flatnonzero(np.concatenate([[True], part[1:] != part[:-1]]))
        h = textvec.mix(np.add.reduceat(mixed, first) + textvec.mix(part[first] + np.uint64(m << 32), 6))
        best = np.lexsort((h, np.add.reduceat(weights, first)))[::-1][: d + 1]
        out.append(h[best])
        if len(first) < d + 1:  # so many parts are empty that two sets may have no other part in common
            empty = np.setdiff1d(np.arange(m, dtype=np.uint64), part[first])
            out.append(textvec.mix(textvec.mix(empty + np.uint64(m << 32), 6)))
    return np.concatenate(out)


def _stars(h: np.ndarray, doc: np.ndarray) -> tuple[np.ndarray, np.ndarray, np.ndarray, np.ndarray]:
    """Of (hash, document) rows: each hash with its smallest document, and edges from the others to it, once each."""
    order = np.lexsort((doc, h))
    h, doc = h[order], doc[order]
    head = np.flatnonzero(np.concatenate([[True], h[1:] != h[:-1]])) if len(h) else np.zeros(0, np.int64)
    low = np.repeat(doc[head], np.diff(np.append(head, len(h))))
    pairs = np.unique(np.stack([doc, low], 1)[doc != low], axis=0)
    return h[head], doc[head], pairs[:, 0], pairs[:, 1]


def _send(n: int, percent: int, counts):
    def run(batches: Iterator[pa.RecordBatch]) -> Iterator[pa.RecordBatch]:
        seen: set[tuple[int, int]] = set()
        weights = counts.value
        hashes: list[np.ndarray] = []
        owners: list[np.ndarray] = []
        held = 0

        def flush() -> Iterator[pa.RecordBatch]:
            h, doc, a, b = _stars(np.concatenate(hashes), np.concatenate(owners))
            for k in range(0, len(h), 200_000):
                yield pa.record_batch([pa.array(h[k : k + 200_000].view(np.int64)), pa.array(doc[k : k + 200_000]), pa.nulls(len(h[k : k + 200_000]), pa.int64())], names=["h", "a", "b"])
            for k in range(0, len(a), 200_000):
                yield pa.record_batch([pa.array(a[k : k + 200_000]), pa.array(a[k : k + 200_000]), pa.array(b[k : k + 200_000])], names=["h", "a", "b"])

        for batch in batches:
            ids = batch.column(0).to_pylist()
            for row, u in textvec.text_shingle_sets(batch.column(1), n):
                if not len(u) or ids[row] is None:
                    continue
                own = (int(textvec.mix(u, 1).sum(dtype=np.uint64)), int(textvec.mix(u, 2).sum(dtype=np.uint64)))
                if own in seen:
                    continue
                seen.add(own)
                h = part_hashes(u, weights[(u & np.uint64(SKETCH - 1)).astype(np.int64)], percent)
                hashes.append(h)
                owners.append(np.full(len(h), ids[row], np.int64))
                held += len(h)
            if held > 2_000_000:
                yield from flush()
                hashes, owners, held = [], [], 0
        if held:
            yield from flush()

    return run


def _meet(batches: Iterator[pa.RecordBatch]) -> Iterator[pa.RecordBatch]:
    """Rows come sorted by h: a hash and a document (a row a task of the scan at most), or an edge (b is set)."""
    left = None
    for batch in batches:
        h, a, b = (c.to_numpy(zero_copy_only=False) if k < 2 else c for k, c in enumerate(batch.columns))
        edge = b.is_valid().to_numpy(zero_copy_only=False)
        if edge.any():
            yield pa.record_batch([pa.array(a[edge]), b.filter(pa.array(edge))], names=["a", "b"])
        h, a = h[~edge], a[~edge]
        if left is not None:
            h, a = np.concatenate([left[0], h]), np.concatenate([left[1], a])
        if not len(h):
            continue
        cut = int(np.searchsorted(h, h[-1]))
        left = h[cut:], a[cut:]
        _, _, x, y = _stars(h[:cut], a[:cut])
        yield pa.record_batch([pa.array(x), pa.array(y)], names=["a", "b"])
    if left is not None:
        _, _, x, y = _stars(*left)
        yield pa.record_batch([pa.array(x), pa.array(y)], names=["a", "b"])


def _sets(n: int):
    def scan(batches: Iterator[pa.RecordBatch]) -> Iterator[pa.RecordBatch]:
        for batch in batches:
            packed = [u.tobytes() for _, u in textvec.text_shingle_sets(batch.column(1), n)]
            yield pa.record_batch([batch.column(0), batch.column(2), pa.array(packed, pa.large_binary()).cast(pa.binary())], names=["doc_id", "tiles", "grams"])

    return scan


def overlaps(left: list[np.ndarray], right: list[np.ndarray]) -> np.ndarray:
    """The product of two incidence matrices, |x and y| for every x of left and y of right."""
    a, b = len(left), len(right)
    rows = np.concatenate([np.repeat(np.arange(a), [len(x) for x in left]), np.repeat(np.arange(b), [len(x) for x in right]) + a])
    grams = np.concatenate([*left, *right])
    order = np.argsort(grams, kind="stable")
    grams, rows = grams[order], rows[order]
    cut = np.flatnonzero(np.concatenate([[True], grams[1:] != grams[:-1]]))
    ends = np.append(cut[1:], len(grams))
    # rows within a column are ascending: those of left come first
    below = np.concatenate([[0], np.cumsum(rows < a)])
    na, nb = below[ends] - below[cut], (ends - cut) - (below[ends] - below[cut])
    total = np.zeros(a * b, dtype=np.int64)
    both = np.flatnonzero((na > 0) & (nb > 0))
    dense = both[na[both] * nb[both] > max(64, a * b // 64)]
    sparse = both[na[both] * nb[both] <= max(64, a * b // 64)]
    if len(sparse):
        # pairs of each column: its left rows repeated over its right rows, a bounded number at a time
        weight = na[sparse] * nb[sparse]
        for part in np.split(sparse, np.flatnonzero(np.diff(np.cumsum(weight) // (1 << 20))) + 1):
            w = na[part] * nb[part]
            k = np.arange(w.sum()) - np.repeat(np.cumsum(w) - w, w)
            col = np.repeat(part, w)
            i, j = rows[cut[col] + k // nb[col]], rows[cut[col] + na[col] + k % nb[col]] - a
            total += np.bincount(i * b + j, minlength=a * b)
    total = total.reshape(a, b)
    for part in np.array_split(dense, -(-len(dense) // 2048)) if len(dense) else []:
        x, y = np.zeros((a, len(part)), np.float32), np.zeros((b, len(part)), np.float32)
        for c, col in enumerate(part):
            x[rows[cut[col] : cut[col] + na[col]], c] = 1
            y[rows[cut[col] + na[col] : ends[col]] - a, c] = 1
        total += np.rint(x @ y.T).astype(np.int64)
    return total


def tile_links(left: list[np.ndarray], right: list[np.ndarray], percent: int) -> np.ndarray:
    """Truth for every pair of left and right: 100 * intersection >= percent * union."""
    nl, nr = np.array([len(x) for x in left]), np.array([len(x) for x in right])
    both = overlaps(left, right)
    return (both * (100 + percent) >= percent * (nl[:, None] + nr[None, :])) & (both > 0)


def _roots(n: int, pairs: Iterator[tuple[int, int]]) -> list[int]:
    parent = list(range(n))

    def find(x: int) -> int:
        while parent[x] != x:
            parent[x] = parent[parent[x]]
            x = parent[x]
        return x

    for x, y in pairs:
        x, y = find(x), find(y)
        if x != y:
            parent[max(x, y)] = min(x, y)
    return [find(x) for x in range(n)]


def _tile_edges(docs: list[int], sides: list[int], sets: list[np.ndarray], percent: int) -> Iterator[tuple[int, int]]:
    """(document, smallest document of the tile in reach) by the links between the tile's sides; side 2 is linked with itself."""
    own = [k for k in range(len(docs)) if sides[k] == 2]
    left, right = (own, own) if own else ([k for k in range(len(docs)) if sides[k] == 0], [k for k in range(len(docs)) if sides[k] == 1])
    if not left or not right:
        return
    if len(docs) == 2:
        x, y = sets
        both = len(np.intersect1d(x, y, assume_unique=True))
        if both and both * (100 + percent) >= percent * (len(x) + len(y)):
            yield max(docs), min(docs)
        return
    order = sorted(range(len(docs)), key=lambda k: docs[k])
    rank = {k: i for i, k in enumerate(order)}
    linked = tile_links([sets[k] for k in left], [sets[k] for k in right], percent)
    i, j = np.nonzero(linked)
    roots = _roots(len(docs), ((rank[left[p]], rank[right[q]]) for p, q in zip(i.tolist(), j.tolist(), strict=True) if left[p] != right[q]))
    for k, root in enumerate(roots):
        if k != root:
            yield docs[order[k]], docs[order[root]]


def _multiply(percent: int):
    def run(batches: Iterator[pa.RecordBatch]) -> Iterator[pa.RecordBatch]:
        tile, docs, sides, sets, out, last = None, [], [], [], [], None
        for batch in batches:
            for t, d, s, g in zip(batch.column(0).to_pylist(), batch.column(1).to_pylist(), batch.column(2).to_pylist(), batch.column(3), strict=True):
                if t != tile:
                    out += _tile_edges(docs, sides, sets, percent)
                    tile, docs, sides, sets = t, [], [], []
                if docs and d == docs[-1] and g.as_buffer().equals(last):
                    continue  # a repeated row
                last = g.as_buffer()
                docs.append(d)
                sides.append(s)
                sets.append(np.frombuffer(g.as_buffer(), np.uint64).copy())
            if len(out) > 10_000:
                yield pa.record_batch([pa.array([x for x, _ in out], pa.int64()), pa.array([y for _, y in out], pa.int64())], names=["a", "b"])
                out = []
        out += _tile_edges(docs, sides, sets, percent)
        yield pa.record_batch([pa.array([x for x, _ in out], pa.int64()), pa.array([y for _, y in out], pa.int64())], names=["a", "b"])

    return run


def _hot(counts: DataFrame, keys: list[str], count: str) -> DataFrame:
    """The keys of groups that hold more than a HOT_KEYS-th of all rows (and HOT_ROWS at least): HOT_KEYS of them at most."""
    rows = counts.agg(F.sum(count)).first()[0] or 0
    return counts.filter(F.col(count) > max(HOT_ROWS, rows // HOT_KEYS)).select(*keys)


def _join_hot(left: DataFrame, right: DataFrame, keys: list[str], hot: DataFrame, how: str = "inner") -> DataFrame:
    """left joined with right, which has a bounded number of rows a key: the hot keys' rows of right are broadcast, so that left's stay
    where they are however many share a key, and the others meet by a shuffle."""
    marks = F.broadcast(hot.withColumn("_hot", F.lit(True)))
    x, y = left.join(marks, keys, "left"), right.join(marks, keys, "left")
    few = F.broadcast(y.filter("_hot").drop("_hot"))
    return x.filter("_hot").drop("_hot").join(few, keys, how).unionByName(x.filter("_hot is null").drop("_hot").join(y.filter("_hot is null").drop("_hot"), keys, how))


def size_bands(percent: int, most: int) -> list[int]:
    """First sizes of bands such that sets which link lie in equal or adjacent bands."""
    first = [1]
    while first[-1] <= most:
        first.append(first[-1] * 100 // percent + 1)
    return first


def _tiles(members: DataFrame, percent: int) -> DataFrame:
    """(doc_id, tiles): the tiles each class representative takes part in, with its side there (2: the only block)."""
    groups = members.groupBy("component").agg(F.count(F.lit(1)).alias("g"), F.sum("n").alias("s")).filter("g > 1")
    groups = materialize(groups, "neighbourhoods")
    hot = _hot(groups, ["component"], "g")
    sized = materialize(_join_hot(members, groups, ["component"], hot), "members")
    fits = (F.col("g") <= BLOCK_DOCS) & (F.col("s") <= BLOCK_SHINGLES)
    one = sized.filter(fits).select("doc_id", F.struct(F.col("component").alias("c"), F.lit(0).alias("p"), F.lit(0).alias("q"), F.lit(2).alias("side")).alias("tile"))
    most = sized.filter(~fits).agg(F.max("n")).first()[0]
    if most is None:
        return one.select("doc_id", F.array("tile").alias("tiles"))
    bands = size_bands(percent, most)
    band = F.lit(0)
    for k, first in enumerate(bands):
        band = F.when(F.col("n") >= first, k).otherwise(band) if k else band
    large = sized.filter(~fits).withColumn("band", band)
    cells = large.groupBy("component", "band").agg(F.greatest(F.ceil(F.count(F.lit(1)) / BLOCK_DOCS), F.ceil(F.sum("n") / BLOCK_SHINGLES)).cast("int").alias("m"))
    cells = materialize(cells, "cells")  # a few bands a neighbourhood
    placed = _join_hot(large, cells, ["component", "band"], cells.select("component", "band").join(F.broadcast(hot), "component", "left_semi")).withColumn("sub", F.pmod(F.xxhash64("doc_id"), F.col("m")).cast("int"))
    other = cells.select("component", F.col("band").alias("band2"), F.col("m").alias("m2"))
    paired = _join_hot(placed, other, ["component"], hot).filter("abs(band - band2) <= 1").withColumn("sub2", F.explode(F.sequence(F.lit(0), F.col("m2") - 1)))
    mine, theirs = F.col("band") * 1_000_000 + F.col("sub"), F.col("band2") * 1_000_000 + F.col("sub2")
    many = paired.select("doc_id", F.struct(F.col("component").alias("c"), F.least(mine, theirs).alias("p"), F.greatest(mine, theirs).alias("q"), F.when(mine == theirs, 2).when(mine < theirs, 0).otherwise(1).alias("side")).alias("tile"))
    return one.unionByName(many).groupBy("doc_id").agg(F.collect_list("tile").alias("tiles"))


def jaccard_components(docs: DataFrame, n: int = 3, percent: int = 90, id_col: str = "doc_id", text_col: str = "text") -> DataFrame:
    """(doc_id, n_shingles, component_id) of every row of docs; see the module's docstring."""
    spark = docs.sparkSession
    texts = docs.select(F.col(id_col).cast("long").alias("doc_id"), F.col(text_col).cast("string").alias("text"))
    scanned = materialize(texts.mapInArrow(_scan(n), "kind byte, doc_id long, n long, fp1 long, fp2 long, counts binary"), "shingle-sets")
    counts = np.zeros(SKETCH, dtype=np.int64)
    # SKETCH numbers, whatever the corpus
    pieces = scanned.filter("kind = 1").select(F.col("doc_id").alias("k"), "counts").repartition("k").mapInArrow(_sum_counts, "k long, counts binary")
    for row in pieces.toLocalIterator():
        counts[row["k"] * PIECE : (row["k"] + 1) * PIECE] = np.frombuffer(zlib.decompress(row["counts"]), np.int64)
    rare = counts <= max(8, 4 * counts.sum() // SKETCH)
    shared = spark.sparkContext.broadcast(np.where(rare, 16, 1).astype(np.int64))
    sizes = scanned.filter("kind = 0").drop("kind", "counts")
    there = "n > 0 and doc_id is not null"
    classes = materialize(sizes.filter(there).groupBy("fp1", "fp2").agg(F.min("doc_id").alias("rep"), F.count(F.lit(1)).alias("copies")), "fingerprints")
    hot = _hot(classes, ["fp1", "fp2", "rep"], "copies")
    known = _join_hot(sizes.filter(there), classes.drop("copies"), ["fp1", "fp2"], hot.drop("rep")).select("doc_id", "n", "rep")
    owned = materialize(known.unionByName(sizes.filter(f"not ({there})").select("doc_id", "n", F.lit(None).cast("long").alias("rep"))), "classes")

    sent = texts.mapInArrow(_send(n, percent, shared), "h long, a long, b long")
    edges = sent.repartition("h").sortWithinPartitions("h").mapInArrow(_meet, "a long, b long")
    near = connected_components(edges, "a", "b")

    reps = owned.filter("rep is not null and doc_id is not null")
    members = near.join(reps, near.node == reps.doc_id).select(F.col("rep").alias("doc_id"), "component", "n").distinct()
    tiles = _tiles(members, percent)
    sets = texts.join(tiles.hint("shuffle_hash"), "doc_id").mapInArrow(_sets(n), "doc_id long, tiles array<struct<c:long,p:int,q:int,side:int>>, grams binary")
    rows = sets.select(F.explode("tiles").alias("t"), "doc_id", "grams").select(F.concat_ws("/", "t.c", "t.p", "t.q").alias("tile"), "doc_id", F.col("t.side").alias("side"), "grams")
    links = rows.repartition("tile").sortWithinPartitions("tile", "doc_id").mapInArrow(_multiply(percent), "a long, b long")
    # rows of one doc_id are one document, whatever their texts
    several = owned.filter("rep is not null").groupBy("doc_id").agg(F.min("rep").alias("b"), F.max("rep").alias("most")).filter("b < most")
    same = owned.filter("rep is not null").join(several, "doc_id").filter("rep != b").select(F.col("rep").alias("a"), "b")
    joined = connected_components(links.unionByName(same), "a", "b").select(F.col("node").alias("rep"), F.col("component").alias("root"))
    rows = _join_hot(owned.filter("rep is not null"), materialize(joined, "roots"), ["rep"], hot.select("rep").distinct(), "left")
    alone = owned.filter("rep is null").withColumn("root", F.lit(None).cast("long"))
    return rows.unionByName(alone).select("doc_id", F.col("n").alias("n_shingles"), F.coalesce("root", "rep", "doc_id").alias("component_id"))
