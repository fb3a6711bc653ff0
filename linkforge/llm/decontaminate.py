"""Benchmark decontamination: Wu-Manber search of benchmark windows in documents, over words.

Words are [^\\x00-\\x2F\\x3A-\\x60\\x7B-\\x7F]+ with A-Z lower-cased. A window is `length` consecutive words of an
item; an item of fewer words, but not none, is one window. Windows of one length make one search table:
a shift table over hashed blocks of two words (one word for windows of one) says how far the window's end may
move, a bucket of each block that ends a window lists the windows to test, and a candidate is confirmed by
comparing its words' hashes and then its bytes. Texts are cut into lanes that are searched in step, so a skip is
one vector operation over all lanes; a lane starts where the one before it ends, so none is missed.

Nothing is shuffled. The tables are broadcast while the items' text is under `limit` bytes, which is checked;
beyond that the items are searched in groups under the limit: the rows go through one search after another, each adding
what it finds, so that a row's result is the same below and above the limit, whatever other row has its doc_id.

Defined results: null text has no words. Null item texts are no items; a null item_id marks hits but is not
listed. Rows of one item_id are one item. Equal rows give equal rows. No items or an empty table give no hits.
Other columns are not read.
"""

from __future__ import annotations

import hashlib
import re
from collections.abc import Iterator

import numpy as np
import pyarrow as pa
from pyspark.sql import DataFrame, SparkSession
from pyspark.sql import functions as F

from linkforge.llm import textvec

WORD = re.compile(rb"[0-9a-z\x80-\xff]+")
#: Words a lane covers, bits of the shift table's index.
LANE, BITS = 2048, 16
LIMIT = 64 << 20


def words_of(text: str | None) -> list[bytes]:
    return WORD.findall(re.sub(rb"[A-Z]", lambda m: m[0].lower(), (text or "").encode()))


def _hash_words(words: list[bytes]) -> np.ndarray:
    data = np.frombuffer(b"".join(words), np.uint8)
    ends = np.cumsum([len(w) for w in words])
    return textvec.span_hashes(data, np.concatenate([[0], ends[:-1]]), ends)


def _block(h: np.ndarray, size: int) -> np.ndarray:
    """The table index of the block that ends at each word; where too few words precede, of what there is."""
    if size == 1:
        return (h >> np.uint64(64 - BITS)).astype(np.int64)
    before = np.concatenate([[np.uint64(0)], h[:-1]]) if len(h) else h
    return (textvec.mix(before * np.uint64(0x9E3779B97F4A7C15) + h) >> np.uint64(64 - BITS)).astype(np.int64)


class Search:
    """The tables of all windows of one length."""

    def __init__(self, length: int, windows: dict[tuple[bytes, ...], list[str | None]]):
        self.length, self.block = length, min(2, length)
        self.patterns, self.items = list(windows), list(windows.values())
        self.shift = np.full(1 << BITS, length - self.block + 1, dtype=np.int64)
        hashed = [_hash_words(list(p)) for p in self.patterns]
        buckets: dict[int, list[int]] = {}
        for n, h in enumerate(hashed):
            at = _block(h, self.block)
            for k in range(self.block - 1, length):
                self.shift[at[k]] = min(self.shift[at[k]], length - 1 - k)
            buckets.setdefault(int(at[-1]), []).append(n)
        # buckets as runs of one list, by table index
        self.first = np.zeros((1 << BITS) + 1, dtype=np.int64)
        for key, members in buckets.items():
            self.first[key + 1] = len(members)
        np.cumsum(self.first, out=self.first)
        self.members = np.array([n for key in sorted(buckets) for n in buckets[key]], dtype=np.int64)
        self.hashes = np.array(hashed, dtype=np.uint64).reshape(len(hashed), length)

    def find(self, h: np.ndarray, doc_of: np.ndarray) -> tuple[np.ndarray, np.ndarray]:
        """(last word, window) of every place where the hashes of all words agree, within one document."""
        n, m = len(h), self.length
        if n < m:
            return np.zeros(0, np.int64), np.zeros(0, np.int64)
        at = _block(h, self.block)
        pos = np.arange(m - 1, n, LANE)
        stop = np.minimum(pos + LANE, n)
        ends = []
        while len(pos):
            s = self.shift[at[pos]]
            hit = s == 0
            if hit.any():
                ends.append(pos[hit])
            pos = pos + np.maximum(s, 1)
            go = pos < stop
            pos, stop = pos[go], stop[go]
        if not ends:
            return np.zeros(0, np.int64), np.zeros(0, np.int64)
        end = np.concatenate(ends)
        end = end[doc_of[end] == doc_of[end - m + 1]]
        count = self.first[at[end] + 1] - self.first[at[end]]
        where = np.repeat(end, count)
        which = self.members[np.repeat(self.first[at[end]], count) + np.arange(count.sum()) - np.repeat(np.cumsum(count) - count, count)]
        for k in range(m):
            same = h[where - m + 1 + k] == self.hashes[which, k]
            where, which = where[same], which[same]
        return where, which


def build(items: list[tuple[str | None, str | None]], length: int) -> list[Search]:
    """The search tables of (item_id as a string, text) rows."""
    by_length: dict[int, dict[tuple[bytes, ...], list[str | None]]] = {}
    for item, text in items:
        words = words_of(text)
        size = min(length, len(words))
        for k in range(len(words) - size + 1 if size else 0):
            owners = by_length.setdefault(size, {}).setdefault(tuple(words[k : k + size]), [])
            if item not in owners:
                owners.append(item)
    return [Search(size, windows) for size, windows in sorted(by_length.items())]


_FOUND = "doc_id long, n_words long, hit_words array<int>, items array<string>"


def _scan(searches, more: bool = False):
    """Adds what is found to what the rows have from a search before; with `more` the text goes on to another."""

    def scan(batches: Iterator[pa.RecordBatch]) -> Iterator[pa.RecordBatch]:
        tables: list[Search] = searches.value
        for batch in batches:
            n_words, hits, items = [], [], []
            earlier = [c.to_pylist() for c in batch.columns[3:5]]
            for at, to, data, offsets in textvec.slices(batch.column(1)):
                data = textvec.LOWER[data]
                starts, ends, first = textvec.word_spans(data, offsets, textvec.ALNUM)
                h = textvec.span_hashes(data, starts, ends)
                counts = np.diff(first)
                doc_of = np.repeat(np.arange(to - at), counts)
                hit = np.zeros(len(h) + 1, dtype=np.int64)
                found: dict[int, set[str]] = {}
                for t in tables:
                    where, which = t.find(h, doc_of)
                    for e, w in zip(where.tolist(), which.tolist(), strict=True):
                        b = e - t.length + 1
                        if all(data[starts[b + k] : ends[b + k]].tobytes() == t.patterns[w][k] for k in range(t.length)):
                            hit[b] += 1
                            hit[e + 1] -= 1
                            found.setdefault(int(doc_of[e]), set()).update(x for x in t.items[w] if x is not None)
                inside = np.concatenate([[0], np.cumsum(np.cumsum(hit[:-1]) > 0)])
                n_words += counts.tolist()
                for k in range(to - at):
                    some = inside[first[k + 1]] > inside[first[k]]
                    hits.append(np.flatnonzero(np.diff(inside[first[k] : first[k + 1] + 1])).tolist() if some else [])
                    items.append(sorted(found.get(k, ())))
            if earlier:
                hits, items = ([sorted({*x, *y}) if x and y else x or y for x, y in zip(now, before, strict=True)] for now, before in zip((hits, items), earlier, strict=True))
            columns = [batch.column(0), *[batch.column(1)] * more, pa.array(n_words, pa.int64()), pa.array(hits, pa.list_(pa.int32())), pa.array(items, pa.list_(pa.string()))]
            yield pa.record_batch(columns, names=["doc_id", *["text"] * more, "n_words", "hit_words", "items"])

    return scan


def _groups(benchmark: DataFrame, limit: int) -> Iterator[list[tuple[str | None, str | None]]]:
    """The items in groups of at most `limit` bytes of text; a longer item makes one alone."""
    rows = benchmark.select(F.col("item_id").cast("string").alias("item_id"), F.col("text").cast("string").alias("text")).filter("text is not null")
    total = rows.agg(F.sum(F.octet_length("text"))).first()[0] or 0
    n = -(-total * 2 // limit) if total > limit else 1
    for k in range(n):
        part = rows if n == 1 else rows.filter(F.pmod(F.xxhash64("item_id", "text"), F.lit(n)) == k)
        yield [(r[0], r[1]) for r in part.toLocalIterator()]


def find_leaks(docs: DataFrame, benchmark: DataFrame, length: int = 10, limit: int = LIMIT) -> DataFrame:
    """(doc_id, n_words, hit_words, items) of every row of docs: positions of hit words, sorted ids of occurring items."""
    spark: SparkSession = docs.sparkSession
    texts = docs.select(F.col("doc_id").cast("long").alias("doc_id"), F.col("text").cast("string").alias("text"))
    searches = [spark.sparkContext.broadcast(build(items, length)) for items in _groups(benchmark, limit)]
    out = texts
    for n, search in enumerate(searches):
        more = n + 1 < len(searches)
        out = out.mapInArrow(_scan(search, more), _FOUND.replace("doc_id long", "doc_id long, text string") if more else _FOUND)
    return out


def leak_digest(docs: DataFrame, benchmark: DataFrame, length: int = 10, limit: int = LIMIT) -> DataFrame:
    """(doc_id, n_words, n_hit, n_items, items_sha256, contaminated) of every row of docs."""
    return find_leaks(docs, benchmark, length, limit).select(
        "doc_id", "n_words", F.size("hit_words").cast("long").alias("n_hit"), F.size("items").cast("long").alias("n_items"), F.sha2(F.array_join("items", ","), 256).alias("items_sha256"), (F.size("hit_words") > 0).alias("contaminated")
    )


def _clean(searches):
    def scan(batches: Iterator[pa.RecordBatch]) -> Iterator[pa.RecordBatch]:
        for batch in batches:
            text = batch.column(batch.schema.get_field_index("text"))
            flags = [len(x) > 0 for b in _scan(searches)(iter([pa.record_batch([pa.nulls(len(text), pa.int64()), text], names=["doc_id", "text"])])) for x in b.column(2).to_pylist()]
            yield batch.filter(pa.array([not f for f in flags]))

    return scan


def drop_leaks(docs: DataFrame, benchmark: DataFrame, length: int = 10, limit: int = LIMIT) -> DataFrame:
    """The rows of docs that hold no benchmark window, with all their columns."""
    out = docs
    for items in _groups(benchmark, limit):
        out = out.mapInArrow(_clean(docs.sparkSession.sparkContext.broadcast(build(items, length))), docs.schema)
    return out


def brute_force(docs: list[tuple[int, str | None]], items: list[tuple[str, str | None]], length: int = 10) -> dict[int, tuple]:
    """doc_id: (n_words, n_hit, n_items, items_sha256, contaminated), for tests."""
    windows: dict[tuple[bytes, ...], set[str]] = {}
    for i, t in items:
        w = words_of(t)
        size = min(length, len(w))
        for k in range(len(w) - size + 1 if size else 0):
            windows.setdefault(tuple(w[k : k + size]), set()).add(i)
    sizes = {len(w) for w in windows}
    out = {}
    for i, t in docs:
        w = words_of(t)
        hit, found = set(), set()
        for size in sizes:
            for k in range(len(w) - size + 1):
                owners = windows.get(tuple(w[k : k + size]))
                if owners:
                    hit.update(range(k, k + size))
                    found |= owners
        out[i] = (len(w), len(hit), len(found), hashlib.sha256(",".join(sorted(found)).encode()).hexdigest(), bool(hit))
    return out
