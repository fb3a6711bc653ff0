"""Substring dedup: near-duplicate passages between documents, by compact windows.

Every document is a sequence of 5-word shingles. Under a hash function the Cartesian tree of the sequence groups its
subsequences by their min-hash: a node stands for all subsequences of its range that hold the place of its smallest
hash. Only nodes at least `run` wide matter; their places (anchors) are about 2 n / run. Frequent shingles, by a table of
counts of fixed size, are ordered after all others, so that an anchor lies in a common line only where nothing else is near.

How wide: two windows of 50 words with a similarity of 0.8 differ in 5 of 46 shingles at most. If neither repeats a
shingle, that is one word changed, put in or left out, or words at the ends; so the two share an equal run of 21 shingles
(25 words), and every function gives that run the same anchor in both. One function is enough; more may be asked for.

The plan:
1. A scan counts shingles into the table, which is summed and broadcast.
2. A scan gives the anchors of its documents, with a hash of the words around each (its context: all that a shortest
   passage over the anchor can reach). Anchors of one signature and context within a task are joined there to the first
   one, and only that one travels.
3. One shuffle by signature joins the travelling anchors in the same way. Exact copies form stars, never all pairs.
4. Signatures with several contexts are resolved: the words around one place of each are brought together by signature.
   Contexts that share a whole window over the anchor are found by the hashes of all such windows. What is left apart is
   compared pair by pair in small groups, and in large ones by the hashes of all two pieces of a window around a changed
   word, so that time and memory follow the number of contexts. Every pair that comes out is verified on its words. A task holds
   two blocks of HOT contexts of a signature at most; larger signatures make a task of every two blocks.
5. The equal runs of two documents are put together where they overlap.

The result has a row a verified passage pair, (doc_id, other_id) with word positions in both; doc_id is the smaller.
Of the documents that hold one passage each is paired with some other, and any two are joined by a path of pairs; by_document() gives
the same from either side.

Defined results: null and short texts have no passage. Documents without an id are left out. Rows of one doc_id
are one document, positions being those in the row's own text; a passage within one document isn't reported. An empty table gives an empty result. Other
columns are not read.
"""

from __future__ import annotations

import zlib
from collections.abc import Iterator

import numpy as np
import pyarrow as pa
from pyspark.sql import DataFrame
from pyspark.sql import functions as F

from linkforge.llm import textvec
from linkforge.llm.ngram_join import PIECE, SKETCH, _sum_counts
from linkforge.session import materialize

SHINGLE = 5
#: Signatures with more contexts than this are not compared pair by pair.
SMALL = 512
#: Contexts that are resolved together, where one signature has not more.
BLOCK = 8_000
#: Rows of one signature that a task holds; more are cut into blocks, and contexts are compared in every two blocks of a signature.
HOT = 40_000
#: Pairs of contexts that are compared together.
PAIRS = 8_000


def slack(words: int, similarity: float) -> int:
    """In how many shingles at most two windows of `words` words at this similarity differ."""
    width = words - SHINGLE + 1
    return width - int(np.ceil(2 * width * similarity / (1 + similarity) - 1e-9))


def equal_run(words: int, similarity: float) -> int:
    """The shingles of the longest run that two such windows share, if none repeats."""
    most = slack(words, similarity)
    if most >= 2 * (SHINGLE - 1):
        raise ValueError("windows so long may differ in several places: lower `words` or raise `similarity`")
    return (words - SHINGLE + 2 - most) // 2


def first_smallest(h: np.ndarray, width: int) -> np.ndarray:
    """The first place of the smallest hash of every range of `width`, by ranges of doubled width."""
    if len(h) < width:
        return np.zeros(0, np.int64)
    best, span = np.arange(len(h)), 1
    while 2 * span <= width:
        a, b = best[:-span], best[span:]
        best, span = np.where(h[b] < h[a], b, a), 2 * span
    n = len(h) - width + 1
    a, b = best[:n], best[width - span : width - span + n]
    return np.where(h[b] < h[a], b, a)


def compact_windows(h: np.ndarray, width: int) -> np.ndarray:
    """Places of the smallest hash of every Cartesian tree node at least `width` wide. Of equal smallest hashes each place that is the
    first one of some range of `width` in the node is among them."""
    return np.unique(first_smallest(h, width))


def _count(batches: Iterator[pa.RecordBatch]) -> Iterator[pa.RecordBatch]:
    counts = np.zeros(SKETCH, np.int64)
    for batch in batches:
        for _, _, data, offsets in textvec.slices(batch.column(0)):
            starts, ends, _ = textvec.word_spans(data, offsets, textvec.NOT_SPACE)
            s = textvec.shingles(textvec.span_hashes(data, starts, ends, lower=True), SHINGLE)
            counts += np.bincount((s & np.uint64(SKETCH - 1)).astype(np.int64), minlength=SKETCH)
    some = [k for k in range(0, SKETCH, PIECE) if counts[k : k + PIECE].any()]
    yield pa.record_batch([pa.array([k // PIECE for k in some], pa.int64()), pa.array([zlib.compress(counts[k : k + PIECE].tobytes(), 1) for k in some], pa.binary())], names=["k", "counts"])


def frequency_levels(texts: DataFrame) -> np.ndarray:
    """For each bucket of shingles 0 to 4: how far it is above the mean. SKETCH bytes, whatever the corpus."""
    counts = np.zeros(SKETCH, np.int64)
    for row in texts.select("text").mapInArrow(_count, "k long, counts binary").repartition("k").mapInArrow(_sum_counts, "k long, counts binary").toLocalIterator():
        counts[row["k"] * PIECE : (row["k"] + 1) * PIECE] = np.frombuffer(zlib.decompress(row["counts"]), np.int64)
    mean = counts.sum() / SKETCH
    return sum((counts > 4**k * mean + 8 * k).astype(np.uint8) for k in range(1, 5))


def _stars(v: np.ndarray, c: np.ndarray, doc: np.ndarray) -> tuple[np.ndarray, np.ndarray, np.ndarray]:
    """Of rows sorted by (signature, context, document): the first row of each context, and pairs of another document's row and it."""
    if not len(v):
        return (np.zeros(0, np.int64),) * 3
    head = np.flatnonzero(np.concatenate([[True], (v[1:] != v[:-1]) | (c[1:] != c[:-1])]))
    of = np.repeat(head, np.diff(np.append(head, len(v))))
    rows = np.flatnonzero(doc != doc[of])
    return head, rows, of[rows]


_ANCHORS = "kind byte, v long, c long, doc_id long, pos int, before byte, after byte, other_id long, other_pos int"


def _anchor_rows(kind: int, cols: list[np.ndarray], left: np.ndarray, right: np.ndarray, block: int | None = None) -> Iterator[pa.RecordBatch]:
    v, c, doc, pos, before, after = cols
    for k in range(0, len(left), 200_000):
        x, y = left[k : k + 200_000], right[k : k + 200_000]
        other = pos[y] if block is None else np.full(len(y), block, np.int32)
        parts = [np.full(len(x), kind, np.int8), v[x], c[x], doc[x], pos[x], before[x], after[x], doc[y], other]
        yield pa.record_batch([pa.array(p) for p in parts], names=[f.split()[0] for f in _ANCHORS.split(", ")])


def _scan(hashes: int, words: int, run: int, levels):
    """Kind 0: anchors that stand for their context; kind 1: pairs of anchors with equal contexts."""
    reach = words - SHINGLE

    def flush(held: list[list[np.ndarray]]) -> Iterator[pa.RecordBatch]:
        if held:
            cols = [np.concatenate(x) for x in zip(*held, strict=True)]
            order = np.lexsort((cols[3], cols[2], cols[1], cols[0]))
            cols = [x[order] for x in cols]
            head, i, j = _stars(*cols[:3])
            yield from _anchor_rows(0, cols, head, head)
            yield from _anchor_rows(1, cols, i, j)

    def scan(batches: Iterator[pa.RecordBatch]) -> Iterator[pa.RecordBatch]:
        level = levels.value
        held: list[list[np.ndarray]] = []
        n_held = 0
        for batch in batches:
            ids = batch.column(0).to_numpy()
            for at, to, data, offsets in textvec.slices(batch.column(1)):
                starts, ends, first = textvec.word_spans(data, offsets, textvec.NOT_SPACE)
                w = textvec.span_hashes(data, starts, ends, lower=True)
                if len(w) < words:
                    continue
                of = np.repeat(np.arange(to - at), np.diff(first))
                long = np.diff(first) >= words
                s = textvec.shingles(w, SHINGLE)
                rank = level[(s & np.uint64(SKETCH - 1)).astype(np.int64)].astype(np.uint64) << np.uint64(61)
                sums = np.zeros(len(w) + 1, np.uint64)
                np.cumsum(w * textvec._power_table("up", textvec._BASE, len(w)), out=sums[1:])
                down = textvec._power_table("down", textvec._INVERSE, len(w) + 1)
                for j in range(hashes):
                    h = textvec.mix(s, 100 + j)
                    place = first_smallest((h >> np.uint64(3)) | rank, run)
                    begin = of[: len(place)]
                    place = place[(begin == of[run + SHINGLE - 2 :]) & long[begin]]
                    place = place[np.concatenate([[True], place[1:] != place[:-1]])] if len(place) else place
                    d = of[place]
                    a, b = np.maximum(place - reach, first[d]), np.minimum(place + SHINGLE + reach, first[d + 1])
                    c = textvec.mix((sums[b] - sums[a]) * down[a] ^ ((place - a).astype(np.uint64) << np.uint64(48)) ^ ((b - a).astype(np.uint64) << np.uint64(32)))
                    held.append([h[place].view(np.int64), c.view(np.int64), ids[at + d], (place - first[d]).astype(np.int32), (place - a).astype(np.int8), (b - place).astype(np.int8)])
                    n_held += len(place)
            if n_held > 1_000_000:
                yield from flush(held)
                held, n_held = [], 0
        yield from flush(held)

    return scan


def _whole_signatures(batches: Iterator[pa.RecordBatch], least: int, most: int | None = None) -> Iterator[tuple[list, int]]:
    """The rows, which come sorted by their first column, in runs of at least so many that hold all rows of their signatures; a signature
    of more than `most` rows comes in runs of its own, which are numbered."""
    held: list[pa.RecordBatch] = []
    n = part = 0

    def joined() -> pa.RecordBatch:
        return pa.Table.from_batches(held).combine_chunks().to_batches()[0]

    for batch in batches:
        if not batch.num_rows:
            continue
        held.append(batch)
        n += batch.num_rows
        first, last = held[0].column(0)[0].as_py(), batch.column(0)[batch.num_rows - 1].as_py()
        if part and first != last or n >= least and first != last:
            rows = joined()
            values = rows.column(0).to_numpy()
            cut = int(np.searchsorted(values, first, "right") if part else np.searchsorted(values, last))
            yield rows.slice(0, cut).columns, part
            held, n, part = [rows.slice(cut)], rows.num_rows - cut, 0
        while most and n > most and held[0].column(0)[0].as_py() == last:
            rows = joined()
            yield rows.slice(0, most).columns, part
            held, n, part = [rows.slice(most)], n - most, part + 1
    if n:
        rows = joined()
        if part and rows.column(0)[0].as_py() != rows.column(0)[n - 1].as_py():
            cut = int(np.searchsorted(rows.column(0).to_numpy(), rows.column(0)[0].as_py(), "right"))
            yield rows.slice(0, cut).columns, part
            rows, part = rows.slice(cut), 0
        yield rows.columns, part


def _join(batches: Iterator[pa.RecordBatch]) -> Iterator[pa.RecordBatch]:
    """Joins anchors that come sorted by (v, c, doc_id, pos): pairs of equal contexts (kind 1), and the first anchor of each context of
    a signature that has several, in several documents (kind 2), with the number of its block in other_pos."""
    for columns, part in _whole_signatures(batches, 50_000, HOT):
        cols = [x.to_numpy() for x in columns]
        head, i, j = _stars(*cols[:3])
        v, doc = cols[0][head], cols[2][head]
        start = np.concatenate([[True], v[1:] != v[:-1]])
        group = np.cumsum(start) - 1
        several = np.zeros(group[-1] + 1, bool)
        several[group[1:][~start[1:] & (doc[1:] != doc[:-1])]] = True
        if part or len(v) and cols[0][0] == cols[0][-1] and len(cols[0]) >= HOT:  # a signature in several runs
            several[:] = True
        head = head[several[group]]
        yield from _anchor_rows(1, cols, i, j)
        yield from _anchor_rows(2, cols, head, head, part)


_AROUND = "v long, doc_id long, pos int, before byte, words binary"


def _around(words: int):
    """The hashes, 3 bytes each, of the words around the places of a document."""
    reach = words - SHINGLE

    def around(batches: Iterator[pa.RecordBatch]) -> Iterator[pa.RecordBatch]:
        for batch in batches:
            ids = batch.column(0).to_numpy()
            places = batch.column(1)
            n_places = places.value_lengths().to_numpy(zero_copy_only=False)
            v_all, pos_all = (places.flatten().field(k).to_numpy(zero_copy_only=False) for k in range(2))
            done = np.concatenate([[0], np.cumsum(n_places)])
            for at, to, data, offsets in textvec.slices(batch.column(2)):
                starts, ends, first = textvec.word_spans(data, offsets, textvec.NOT_SPACE)
                raw = np.ascontiguousarray(textvec.span_hashes(data, starts, ends, lower=True).view(np.uint8).reshape(-1, 8)[:, 5:]).tobytes()
                pos, v = pos_all[done[at] : done[to]].astype(np.int64), v_all[done[at] : done[to]]
                d = np.repeat(np.arange(to - at), n_places[at:to])
                there = pos + SHINGLE <= np.diff(first)[d]  # else the place is in another row of this doc_id
                pos, v, d = pos[there], v[there], d[there]
                a, b = np.maximum(pos - reach, 0), np.minimum(pos + SHINGLE + reach, np.diff(first)[d])
                near = [raw[3 * x : 3 * y] for x, y in zip((first[d] + a).tolist(), (first[d] + b).tolist(), strict=True)]
                for k in range(0, len(near), 5_000):
                    part = slice(k, k + 5_000)
                    yield pa.record_batch([pa.array(v[part]), pa.array(ids[at + d[part]]), pa.array(pos[part].astype(np.int32)), pa.array((pos - a)[part].astype(np.int8)), pa.array(near[part], pa.binary())], names=[f.split()[0] for f in _AROUND.split(", ")])

    return around


def _labels(n: int, i: np.ndarray, j: np.ndarray, label: np.ndarray | None = None) -> np.ndarray:
    """The smallest of the n rows that each is joined to by pairs (and by an earlier labelling)."""
    label = np.arange(n) if label is None else label.copy()
    while True:
        before = label.copy()
        low = np.minimum(label[i], label[j])
        np.minimum.at(label, label[i], low)
        np.minimum.at(label, label[j], low)
        label = label[label]
        if (label == before).all():
            return label


def _shared(key: np.ndarray, row: np.ndarray, label: np.ndarray | None = None) -> tuple[np.ndarray, np.ndarray]:
    """(row, smallest row of its key), once each, where these (or the labels of both) differ."""
    if not len(key):
        return row, row
    order = np.argsort(key)
    key, row = key[order], row[order]
    head = np.flatnonzero(np.concatenate([[True], key[1:] != key[:-1]]))
    size = np.diff(np.append(head, len(key)))
    several = np.repeat(size > 1, size)
    low = np.repeat(np.minimum.reduceat(row, head), size)[several].astype(np.int64)
    row = row[several].astype(np.int64)
    apart = row != low if label is None else label[row] != label[low]
    if not apart.any():
        return row[:0], row[:0]
    pairs = np.unique((row[apart] << 32) | low[apart])
    return pairs >> 32, pairs & 0xFFFFFFFF


class Contexts:
    """The words around anchors, a row each, the anchor's SHINGLE words in the middle; `lo` and `hi` bound what a row has of the text."""

    def __init__(self, m: np.ndarray, lo: np.ndarray, hi: np.ndarray, words: int, similarity: float):
        self.m, self.lo, self.hi, self.words, self.similarity = m, lo, hi, words, similarity
        self.reach = words - SHINGLE
        self.size = 2 * self.reach + SHINGLE
        self.sums = np.zeros((len(m), self.size + 1), np.uint64)
        np.multiply(m, textvec._power_table("up", textvec._BASE, self.size)[None, :], out=self.sums[:, 1:])
        np.cumsum(self.sums, axis=1, out=self.sums)
        self.down = textvec._power_table("down", textvec._INVERSE, self.size + 1)

    def take(self, rows: np.ndarray) -> Contexts:
        return Contexts(self.m[rows], self.lo[rows], self.hi[rows], self.words, self.similarity)

    def flip(self) -> Contexts:
        return Contexts(np.ascontiguousarray(self.m[:, ::-1]), self.size - self.hi, self.size - self.lo, self.words, self.similarity)

    def piece(self, a: int, b: int) -> np.ndarray:
        """A hash of columns a to b of every row."""
        return textvec.mix((self.sums[:, b] - self.sums[:, a]) * self.down[a], b - a)

    def windows(self, words: int, group: np.ndarray) -> tuple[np.ndarray, np.ndarray]:
        """(key, row) of every window of so many words over the anchor, equal keys in one group for equal windows."""
        first = np.arange(self.reach + SHINGLE - words, self.reach + 1)
        h = (self.sums[:, first + words] - self.sums[:, first]) * self.down[first][None, :]
        good = (first[None, :] >= self.lo[:, None]) & (first[None, :] + words <= self.hi[:, None])
        row = np.broadcast_to(np.arange(len(self.m))[:, None], h.shape)[good]
        return textvec.mix(h[good] + textvec.mix(group.astype(np.uint64), 3)[row]), row

    def runs(self, i: np.ndarray, j: np.ndarray) -> tuple[np.ndarray, np.ndarray]:
        """The first column of the equal run over the anchors of two rows, and the one after it."""
        a, b = np.empty(len(i), np.int64), np.empty(len(i), np.int64)
        r = self.reach
        for k in range(0, len(i), PAIRS):
            x, y = i[k : k + PAIRS], j[k : k + PAIRS]
            col = np.arange(self.size)[None, :]
            other = (self.m[x] != self.m[y]) | (col < np.maximum(self.lo[x], self.lo[y])[:, None]) | (col >= np.minimum(self.hi[x], self.hi[y])[:, None])
            edge = np.ones((len(x), 1), bool)
            off = other[:, r : r + SHINGLE].any(axis=1)  # not the same anchor
            a[k : k + PAIRS] = r - np.concatenate([other[:, :r][:, ::-1], edge], axis=1).argmax(axis=1)
            b[k : k + PAIRS] = r + SHINGLE + np.concatenate([other[:, r + SHINGLE :], edge], axis=1).argmax(axis=1)
            b[k : k + PAIRS][off] = a[k : k + PAIRS][off]
        return a, b

    def _beyond(self, i: np.ndarray, j: np.ndarray, a: np.ndarray, b: np.ndarray) -> tuple[np.ndarray, np.ndarray]:
        """Windows (first columns, -1 for none) of pairs whose run a to b is cut short on the left by one word changed, put in or left out."""
        x, y = np.full(len(i), -1), np.full(len(i), -1)
        at = a - 1  # the word that differs
        need = self.words - 1 - (b - a)  # words wanted beyond it
        for more_x, more_y in ((1, 1), (1, 0), (0, 1)):
            left = np.flatnonzero((x < 0) & (at >= np.maximum(self.lo[i], self.lo[j])) & (need >= 0))
            # the last words of both far pieces, and how many are equal from there
            ex, ey = at[left] + 1 - more_x, at[left] + 1 - more_y
            room = np.minimum(ex - self.lo[i[left]], ey - self.lo[j[left]])
            left, ex, ey = (z[room >= need[left]] for z in (left, ex, ey))
            for near in (1, 2):  # most differ in the first words already
                some = need[left] >= near
                same = ~some | (self.m[i[left], np.maximum(ex - near, 0)] == self.m[j[left], np.maximum(ey - near, 0)])
                left, ex, ey = left[same], ex[same], ey[same]
            if not len(left):
                continue
            back = np.arange(1, int(need[left].max(initial=0)) + 1)
            px, py = np.maximum(ex[:, None] - back, 0), np.maximum(ey[:, None] - back, 0)
            good = ((self.m[i[left][:, None], px] == self.m[j[left][:, None], py]) | (back[None, :] > need[left][:, None])).all(axis=1)
            left, ex, ey = left[good], ex[good], ey[good]
            fit = lambda start, rows: np.clip(start, self.lo[rows], self.hi[rows] - self.words)
            x[left] = fit(ex - need[left] - (1 - more_x), i[left])
            y[left] = fit(ey - need[left] - (1 - more_y), j[left])
        return x, y

    def near(self, i: np.ndarray, j: np.ndarray) -> tuple[np.ndarray, np.ndarray, np.ndarray]:
        """(which of the pairs have windows over the anchor that differ in one place or at the ends, the windows' first columns in both)."""
        a, b = self.runs(i, j)
        kept = np.flatnonzero(b - a >= equal_run(self.words, self.similarity) + SHINGLE - 1)
        i, j, a, b = i[kept], j[kept], a[kept], b[kept]
        # a run so long that words at the ends may differ
        whole = b - a >= self.words - slack(self.words, self.similarity)
        fit = lambda rows: np.minimum(a, self.hi[rows] - self.words)
        x, y = np.where(whole, fit(i), -1), np.where(whole, fit(j), -1)
        rest = np.flatnonzero(~whole)
        if len(rest):
            x[rest], y[rest] = self._beyond(i[rest], j[rest], a[rest], b[rest])
            rest = rest[x[rest] < 0]
        if len(rest):
            rows, back = np.unique(np.concatenate([i[rest], j[rest]]), return_inverse=True)
            fx, fy = self.take(rows).flip()._beyond(back[: len(rest)], back[len(rest) :], self.size - b[rest], self.size - a[rest])
            x[rest], y[rest] = np.where(fx < 0, -1, self.size - fx - self.words), np.where(fy < 0, -1, self.size - fy - self.words)
        good = np.flatnonzero(x >= 0)
        return kept[good], x[good], y[good]

    def jaccard(self, i, x, j, y) -> np.ndarray:
        """The similarity of the shingle sets of two windows each."""
        out = np.zeros(len(i))
        span, width = np.arange(self.words), self.words - SHINGLE + 1
        steps = textvec._STEP_VALUES[:SHINGLE]

        def distinct(s: np.ndarray) -> np.ndarray:
            return 1 + (s[:, 1:] != s[:, :-1]).sum(axis=1)

        for k in range(0, len(i), PAIRS):
            part = slice(k, k + PAIRS)
            held = (self.m[rows[part][:, None], at[part][:, None] + span] for rows, at in ((i, x), (j, y)))
            s = [sum(w[:, z : z + width] * steps[z] for z in range(SHINGLE)) for w in held]
            total = distinct(np.sort(np.concatenate(s, axis=1), axis=1))
            out[part] = (distinct(np.sort(s[0], axis=1)) + distinct(np.sort(s[1], axis=1)) - total) / total
        return out


def _changed_word_keys(c: Contexts) -> Iterator[tuple[np.ndarray, np.ndarray]]:
    """(key, row) sets such that two rows whose windows over the anchor differ in one word inside share a key of one set: the hashes of
    the pieces on both sides of a word, and of two pieces with nothing between. The longer piece holds the anchor."""
    r, n = c.reach, c.words
    for side in (c, c.flip()):
        last: dict[int, np.ndarray] = {}  # the pieces that end at the word beyond `at`, by length
        for a in range(r):
            at = r - 1 - a
            before, last = last, {}
            for m in range(SHINGLE, min(n - 1 - (equal_run(n, c.similarity) + SHINGLE - 1), at, n - 1 - SHINGLE - a) + 1):
                end = at + n - m
                right = side.piece(at + 1, end)
                keys, rows = [], []
                last[m] = side.piece(at - m, at) * np.uint64(3)
                far = before[m] if m in before else side.piece(at + 1 - m, at + 1) * np.uint64(3)
                for left, piece in ((at, last[m]), (at + 1, far)):
                    good = np.flatnonzero((side.lo <= left - m) & (side.hi >= end))
                    keys.append((right + piece)[good])
                    rows.append(good)
                yield np.concatenate(keys), np.concatenate(rows)


def link_contexts(c: Contexts, group: np.ndarray) -> tuple[np.ndarray, ...]:
    """Pairs of rows of one group that share a window over the anchor: (i, j, first and end column in i, first column in j, similarity).

    Any two rows that do are joined by a path of pairs. group is ascending.
    """
    n = len(group)
    i, j = _shared(*c.windows(c.words, group))
    a, b = c.runs(i, j)
    exact = b - a >= c.words  # but for a collision of hashes
    out = [(i[exact], j[exact], a[exact], b[exact], a[exact], np.ones(int(exact.sum())))]
    label = _labels(n, i[exact], j[exact])

    def add(x: np.ndarray, y: np.ndarray) -> None:
        """Compares pairs of different labels; those that are similar and join something new are kept."""
        nonlocal label
        for k in range(0, len(x), PAIRS):
            p, q = x[k : k + PAIRS], y[k : k + PAIRS]
            apart = label[p] != label[q]
            p, q = p[apart], q[apart]
            which, px, qx = c.near(p, q)
            p, q = p[which], q[which]
            # one pair of each two labels first: most of the others are joined by it
            for all_others in (False, True):
                if not len(p):
                    break
                u, w = np.minimum(label[p], label[q]), np.maximum(label[p], label[q])
                first = np.arange(len(p)) if all_others else np.unique(u << 32 | w, return_index=True)[1]
                similarity = c.jaccard(p[first], px[first], q[first], qx[first])
                parent: dict[int, int] = {}

                def root(z: int) -> int:
                    while parent.get(z, z) != z:
                        z = parent[z]
                    return z

                good, kept = np.flatnonzero(similarity >= c.similarity - 1e-9), []
                for e, s, t in zip(good.tolist(), u[first[good]].tolist(), w[first[good]].tolist(), strict=True):
                    s, t = root(s), root(t)
                    if s != t:
                        parent[max(s, t)] = min(s, t)
                        kept.append(e)
                e = first[kept]
                out.append((p[e], q[e], px[e], px[e] + c.words, qx[e], similarity[kept]))
                label = _labels(n, p[e], q[e], label)
                left = np.ones(len(p), bool)
                left[first] = False
                left &= label[p] != label[q]
                p, q, px, qx = p[left], q[left], px[left], qx[left]

    # rows that share the longest equal run with a row of another label
    key, row = c.windows(equal_run(c.words, c.similarity) + SHINGLE - 1, group)
    order = np.argsort(key)
    key, row = key[order], row[order]
    head = np.flatnonzero(np.concatenate([[True], key[1:] != key[:-1]])) if len(key) else np.zeros(0, np.int64)
    if len(head):
        of = label[row]
        mixed = np.minimum.reduceat(of, head) != np.maximum.reduceat(of, head)
        left = np.unique(row[np.repeat(mixed, np.diff(np.append(head, len(key))))])
        starts = np.flatnonzero(np.concatenate([[True], group[left][1:] != group[left][:-1]])) if len(left) else left
        sizes = np.diff(np.append(starts, len(left)))
        before = np.arange(len(left)) - np.repeat(starts, sizes)  # rows of the group before each
        before[np.repeat(sizes > SMALL, sizes)] = 0
        for part in np.split(np.arange(len(left)), np.flatnonzero(np.diff(np.cumsum(before) // (1 << 18))) + 1):
            x = np.repeat(part, before[part])
            y = np.arange(len(x)) - np.repeat(np.cumsum(before[part]) - before[part], before[part]) + np.repeat(part - before[part], before[part])
            add(left[x], left[y])
        for s, size in zip(starts.tolist(), sizes.tolist(), strict=True):
            if size > SMALL:
                rows = left[s : s + size]
                of = label[rows]
                for key, row in _changed_word_keys(c.take(rows)):
                    x, y = _shared(key, row, of)
                    if len(x):
                        add(rows[x], rows[y])
                        of = label[rows]
                        if (of == of[0]).all():
                            break
                # and words at the ends
                x, y = _shared(*c.take(rows).windows(c.words - slack(c.words, c.similarity), np.zeros(size)))
                add(rows[x], rows[y])
    return tuple(np.concatenate([o[k] for o in out]) for k in range(6))


_SEGMENTS = "doc_id long, other_id long, start_word int, end_word int, other_start int, other_end int, jaccard double"


def _segment_rows(doc, other, start, end, other_start, jaccard) -> pa.RecordBatch:
    """The smaller id first."""
    other_end = other_start + end - start
    turn = doc > other
    pick = lambda x, y: np.where(turn, y, x)
    parts = [pick(doc, other), pick(other, doc), pick(start, other_start).astype(np.int32), pick(end, other_end).astype(np.int32), pick(other_start, start).astype(np.int32), pick(other_end, end).astype(np.int32), jaccard]
    return pa.record_batch([pa.array(p) for p in parts], names=[f.split()[0] for f in _SEGMENTS.split(", ")])


def _resolve(words: int, similarity: float):
    """Passages by the contexts around them, of rows that come sorted by (v, doc_id, pos)."""
    reach = words - SHINGLE
    size = 2 * reach + SHINGLE

    def run(batches: Iterator[pa.RecordBatch]) -> Iterator[pa.RecordBatch]:
        for columns, _ in _whole_signatures(batches, BLOCK):
            v, doc, pos, before = (x.to_numpy() for x in columns[:4])
            data, offsets = textvec.string_buffers(columns[4])
            counts = np.diff(offsets) // 3
            lo = reach - before.astype(np.int64)
            m = np.zeros((len(v), size), np.uint32)
            for k in range(0, len(v), BLOCK):
                n = counts[k : k + BLOCK]
                wide = np.zeros((int(n.sum()), 4), np.uint8)
                wide[:, :3] = data[offsets[k] : offsets[min(k + BLOCK, len(v))]].reshape(-1, 3)
                row = np.repeat(np.arange(k, k + len(n)), n)
                m[row, np.arange(len(row)) - np.repeat(np.cumsum(n) - n, n) + lo[row]] = wide.view(np.uint32).reshape(-1)
            group = np.cumsum(np.concatenate([[0], v[1:] != v[:-1]]))
            i, j, a, b, other_a, jaccard = link_contexts(Contexts(m, lo, lo + counts, words, similarity), group)
            far = doc[i] != doc[j]
            i, j, a, b, other_a, jaccard = (x[far] for x in (i, j, a, b, other_a, jaccard))
            for k in range(0, len(i), 200_000):
                p = slice(k, k + 200_000)
                yield _segment_rows(doc[i[p]], doc[j[p]], pos[i[p]] + a[p] - reach, pos[i[p]] + b[p] - reach, pos[j[p]] + other_a[p] - reach, jaccard[p])

    return run


def _equal(words: int):
    """Passages of pairs of anchors with equal contexts."""

    def run(batches: Iterator[pa.RecordBatch]) -> Iterator[pa.RecordBatch]:
        for batch in batches:
            doc, pos, before, after, other, other_pos = (x.to_numpy().astype(np.int64) for x in batch.columns)
            yield _segment_rows(doc, other, pos - before, pos + after, other_pos - before, np.ones(len(doc)))

    return run


def _merge(batches: Iterator[pa.RecordBatch]) -> Iterator[pa.RecordBatch]:
    """Puts overlapping equal runs together, of rows that come sorted by (doc_id, other_id, place in one less that in the other, start)."""
    for columns, _ in _whole_signatures(batches, 50_000):
        doc, other, start, end, other_start, other_end, jaccard = (x.to_numpy() for x in columns[:7])
        shift = other_start - start
        new = np.concatenate([[True], (doc[1:] != doc[:-1]) | (other[1:] != other[:-1]) | (shift[1:] != shift[:-1]) | (jaccard[1:] != jaccard[:-1])])
        # the furthest end so far within a run of rows that only differ in their place
        part = np.cumsum(new) - 1
        furthest = np.maximum.accumulate(end + part * (1 << 32)) - part * (1 << 32)
        alike = np.concatenate([[False], (start[1:] == start[:-1]) & (end[1:] == end[:-1])])
        fresh = new | np.concatenate([[True], start[1:] > furthest[:-1]]) | ((jaccard < 1) & ~alike)
        head = np.flatnonzero(fresh)
        last = np.append(head[1:], len(doc)) - 1
        yield _segment_rows(doc[head], other[head], start[head], furthest[last], other_start[head], jaccard[head])


def _tiled(places: DataFrame) -> DataFrame:
    """(v, doc_id, pos) with every two blocks of a signature of several under a signature of their own, so that no group of contexts is
    larger than two blocks and each two contexts are in one."""
    blocks = materialize(places.filter("block > 0").groupBy("v").agg(F.max("block").alias("last")), "blocks")
    if blocks.isEmpty():
        return places.drop("block")
    others = F.filter(F.sequence(F.lit(0), F.col("last")), lambda q: q != F.col("block"))
    tiles = F.transform(others, lambda q: F.xxhash64("v", F.least("block", q), F.greatest("block", q)))
    marked = places.join(blocks, "v", "left")
    return marked.select(F.explode(F.when(F.col("last").isNull(), F.array("v")).otherwise(tiles)).alias("v"), "doc_id", "pos")


def shared_passages(docs: DataFrame, words: int = 50, hashes: int = 1, similarity: float = 0.8) -> DataFrame:
    """(doc_id, other_id, start_word, end_word, other_start, other_end, jaccard) of verified passages of at least `words` words."""
    texts = docs.select(F.col("doc_id").cast("long").alias("doc_id"), F.col("text").cast("string").alias("text"))
    bodies = texts.filter("doc_id is not null and text is not null")
    levels = docs.sparkSession.sparkContext.broadcast(frequency_levels(bodies))
    anchors = materialize(bodies.mapInArrow(_scan(hashes, words, equal_run(words, similarity), levels), _ANCHORS), "anchors")
    order = ["v", "c", "doc_id", "pos"]
    travelling = anchors.filter("kind = 0").select(*order, "before", "after")
    met = materialize(travelling.repartition("v").sortWithinPartitions(*order).mapInArrow(_join, _ANCHORS), "met")
    places = _tiled(met.filter("kind = 2").select("v", "doc_id", "pos", F.col("other_pos").alias("block"))).groupBy("doc_id").agg(F.collect_set(F.struct("v", "pos")).alias("places"))
    around = bodies.join(places.hint("shuffle_hash"), "doc_id").select("doc_id", "places", "text").mapInArrow(_around(words), _AROUND)
    similar = around.repartition("v").sortWithinPartitions("v", "doc_id", "pos").mapInArrow(_resolve(words, similarity), _SEGMENTS)
    equal = anchors.unionByName(met).filter("kind = 1 and before + after >= %d" % words).select("doc_id", "pos", "before", "after", "other_id", "other_pos").mapInArrow(_equal(words), _SEGMENTS)
    found = similar.unionByName(equal).repartition("doc_id", "other_id")
    return found.sortWithinPartitions("doc_id", "other_id", F.col("other_start") - F.col("start_word"), "jaccard", "start_word", "end_word").mapInArrow(_merge, _SEGMENTS)


def by_document(passages: DataFrame) -> DataFrame:
    """The passages of each document: every pair a second time with its documents exchanged, so that whatever holds a shared passage
    is the doc_id of a row."""
    names = [f.split()[0] for f in _SEGMENTS.split(", ")]
    own = F.struct(*names)
    turned = F.struct(*(F.col(c).alias(n) for n, c in zip(names, ("other_id", "doc_id", "other_start", "other_end", "start_word", "end_word", "jaccard"), strict=True)))
    return passages.select(F.explode(F.array(own, turned)).alias("x")).select("x.*")


def cut_passages(docs: DataFrame, passages: DataFrame) -> DataFrame:
    """docs without the passages that a smaller doc_id holds too; white space between the words left is one space."""
    spans = passages.select(F.greatest("doc_id", "other_id").alias("_id"), F.when(F.col("doc_id") > F.col("other_id"), F.struct("start_word", "end_word")).otherwise(F.struct(F.col("other_start").alias("start_word"), F.col("other_end").alias("end_word"))).alias("span"))
    by_doc = spans.groupBy("_id").agg(F.collect_set("span").alias("_spans"))
    joined = docs.join(by_doc, docs.doc_id == by_doc._id, "left")
    words = F.filter(F.split("text", r"[\x20\x09-\x0D]+"), lambda w: w != "")
    kept = F.array_join(F.filter(words, lambda w, i: ~F.exists("_spans", lambda s: (i >= s["start_word"]) & (i < s["end_word"]))), " ")
    return joined.withColumn("text", F.when(F.col("_spans").isNull(), F.col("text")).otherwise(kept)).select(*docs.columns)
