"""Byte-level BPE encoding and decoding: each distinct word is encoded once in the whole job.

1. A scan cuts texts into pre-tokens (see pieces.py) and numbers the distinct ones of its block of texts. The
   positions are a compressed sequence of these numbers; the distinct pre-tokens go, in compressed
   lists, to the bucket of their hash. Sequences and lists are two scans, which number alike because a plan
   without a shuffle gives the same rows in the same order each time; over any other plan the documents are
   written first. A check sum a block, sent by both, stops the job should they ever differ.
2. All lists of a bucket meet in one task, which encodes each distinct pre-token once and returns the ids in
   each list's order. Frequent words cost one entry a block, so no bucket is hot.
3. Ids go back to their block, meet its sequences and are put in place by position.

Decoding joins ids with the token-byte table: the table has a row an id, fixed by the vocabulary, so it is
taken along to the tasks and looked up by position.

Defined results: null text is empty and has no ids. A null doc_id stays null. Equal rows give equal rows. An
empty table gives an empty result. Other columns are not read. Text is encoded as ordinary text: no special
tokens.
"""

from __future__ import annotations

import hashlib
import re
import zlib
from collections.abc import Callable, Iterator

import numpy as np
import pyarrow as pa
from pyspark import TaskContext
from pyspark.sql import DataFrame
from pyspark.sql import functions as F

from linkforge.llm import pieces, textvec
from linkforge.session import materialize

#: A block of texts is closed at so many distinct pre-tokens, or so many in all; bounds the memory of a task.
BLOCK_WORDS, BLOCK_PIECES = 400_000, 6_000_000

_FRAME = "kind byte, block long, bucket int, doc_ids array<long>, n_pieces array<int>, packed binary, lists binary"


def _pack(a: np.ndarray) -> bytes:
    """Compressed 32-bit numbers, a plane a byte."""
    return zlib.compress(np.ascontiguousarray(a.astype("<u4").view(np.uint8).reshape(-1, 4).T).tobytes(), 1)


def _unpack(b: bytes) -> np.ndarray:
    planes = np.frombuffer(zlib.decompress(b), np.uint8).reshape(4, -1)
    return np.ascontiguousarray(planes.T).view("<u4").reshape(-1).astype(np.int64)


def _frame(kind: int, block: int, bucket: int, doc_ids: list, n_pieces: list, packed: bytes, lists: bytes) -> tuple:
    return kind, block, bucket, doc_ids, n_pieces, packed, lists


def _frames(rows: list[tuple]) -> pa.RecordBatch:
    types = [pa.int8(), pa.int64(), pa.int32(), pa.list_(pa.int64()), pa.list_(pa.int32()), pa.binary(), pa.binary()]
    return pa.record_batch([pa.array([r[k] for r in rows], t) for k, t in enumerate(types)], names=["kind", "block", "bucket", "doc_ids", "n_pieces", "packed", "lists"])


def _cut(buckets: int, sequences: bool):
    def run(batches: Iterator[pa.RecordBatch]) -> Iterator[pa.RecordBatch]:
        block = TaskContext.get().partitionId() << 20
        index: dict[int, int] = {}
        words: list[bytes] = []
        hashes: list[int] = []
        held = 0

        def lists() -> list[tuple]:
            where = np.array(hashes, np.uint64) % np.uint64(buckets)
            order = np.argsort(where, kind="stable")
            ends = np.searchsorted(where[order], np.arange(buckets + 1))
            out = []
            for b in range(buckets):
                members = order[ends[b] : ends[b + 1]]
                if len(members):
                    own = [words[k] for k in members]
                    out.append(_frame(0, block, b, [], [], _pack(members), _pack(np.array([len(w) for w in own])) + b"|" + zlib.compress(b"".join(own), 1)))
            return out

        def close() -> Iterator[pa.RecordBatch]:
            out = [] if sequences else lists()
            for k in range(0, len(out), 256):
                yield _frames(out[k : k + 256])
            if words:
                numbered = np.array(hashes, np.uint64) * (np.arange(len(hashes), dtype=np.uint64) * np.uint64(2) + np.uint64(1))
                yield _frames([_frame(2, block, 0, [], [], int(numbered.sum(dtype=np.uint64)).to_bytes(8, "little"), b"")])

        for batch in batches:
            ids = batch.column(0).to_pylist()
            for at, to, data, offsets in textvec.slices(batch.column(1)):
                if len(words) > BLOCK_WORDS or held > BLOCK_PIECES:
                    yield from close()
                    block, index, words, hashes, held = block + 1, {}, [], [], 0
                starts, ends, first = pieces.covering_pieces(data, offsets)
                held += len(starts)
                unique, one, back = np.unique(textvec.span_hashes(data, starts, ends), return_index=True, return_inverse=True)
                raw = data.tobytes()
                keys = unique.tolist()
                for k, h in enumerate(keys):
                    if h not in index:
                        index[h] = len(words)
                        words.append(raw[starts[one[k]] : ends[one[k]]])
                        hashes.append(h)
                if sequences:
                    where = np.fromiter((index[h] for h in keys), np.int64, len(keys))
                    yield _frames([_frame(1, block, 0, ids[at:to], np.diff(first).tolist(), _pack(where[back]), b"")])
        yield from close()

    return run


def _encode(path: str, pattern: str):
    def run(batches: Iterator[pa.RecordBatch]) -> Iterator[pa.RecordBatch]:
        encoding = pieces.rank_encoder(path, pattern)
        known: dict[bytes, list[int]] = {}
        bucket = None
        for batch in batches:
            out = []
            for b, block, packed, lists in zip(*(batch.column(k).to_pylist() for k in range(4)), strict=True):
                if not lists:  # a check sum: passed on
                    out.append((block, 2, packed, b"", b""))
                    continue
                if b != bucket:
                    bucket, known = b, {}
                d = zlib.decompressobj()
                planes = np.frombuffer(d.decompress(lists), np.uint8).reshape(4, -1)
                sizes = np.ascontiguousarray(planes.T).view("<u4").reshape(-1).astype(np.int64)
                raw = zlib.decompress(d.unused_data[1:])
                ends = np.cumsum(sizes).tolist()
                ids, counts, a = [], [], 0
                for e in ends:
                    w = raw[a:e]
                    a = e
                    x = known.get(w)
                    if x is None:
                        x = known[w] = encoding.encode_ordinary(w.decode())
                    ids += x
                    counts.append(len(x))
                out.append((block, 0, packed, _pack(np.array(counts)), _pack(np.array(ids, np.int64))))
            types = [pa.int64(), pa.int8(), pa.binary(), pa.binary(), pa.binary()]
            yield pa.record_batch([pa.array([r[k] for r in out], t) for k, t in enumerate(types)], names=["block", "kind", "members", "counts", "ids"])

    return run


def _assemble(then: Callable[[list, np.ndarray, np.ndarray], pa.RecordBatch]):
    """Puts a block's ids in place: from its encoded lists and its sequences, each with a check sum (kind 2)."""

    def run(lists: pa.Table, sequences: pa.Table) -> pa.Table:
        flat, first, sizes = np.zeros(0, np.int32), np.zeros(0, np.int64), np.zeros(0, np.int64)
        parts, sums = [], set()
        for kind, packed, counts, ids in zip(*(lists.column(c).to_pylist() for c in ("kind", "members", "counts", "ids")), strict=True):
            if kind == 2:
                sums.add(packed)
            else:
                parts.append((_unpack(packed), _unpack(counts), _unpack(ids)))
        if parts:
            members, counts, ids = (np.concatenate([p[k] for p in parts]) for k in range(3))
            flat, first, sizes = ids.astype(np.int32), np.zeros(len(members), np.int64), np.zeros(len(members), np.int64)
            first[members], sizes[members] = np.cumsum(counts) - counts, counts
        rows = list(zip(*(sequences.column(c).to_pylist() for c in ("kind", "packed", "doc_ids", "n_pieces")), strict=True))
        if sums ^ {r[1] for r in rows if r[0] == 2}:
            raise RuntimeError("the documents' rows changed between two scans of one query; write them to a table first")
        out = []
        for kind, packed, doc_ids, n_pieces in rows:
            if kind == 1:
                ids, ends = pieces.ragged(flat, first, sizes, _unpack(packed))
                out.append(then(doc_ids, ids, ends[np.concatenate([[0], np.cumsum(n_pieces)]).astype(np.int64)]))
        return pa.Table.from_batches(out or [then([], np.zeros(0, np.int32), np.zeros(1, np.int64))])

    return run


def _assembled(docs: DataFrame, path: str, pattern: str, then, schema: str) -> DataFrame:
    buckets = int(docs.sparkSession.conf.get("spark.sql.shuffle.partitions"))
    texts = docs.select(F.col("doc_id").cast("long").alias("doc_id"), F.col("text").cast("string").alias("text"))
    if re.search("Exchange|Sort|Python|Pandas|Arrow|Limit|Sample", texts._jdf.queryExecution().executedPlan().toString()):
        texts = materialize(texts, "texts")
    lists = texts.mapInArrow(_cut(buckets, False), _FRAME).select("bucket", "block", "packed", "lists")
    encoded = lists.repartition(buckets, "bucket").sortWithinPartitions("bucket").mapInArrow(_encode(path, pattern), "block long, kind byte, members binary, counts binary, ids binary")
    sequences = texts.mapInArrow(_cut(buckets, True), _FRAME).select("block", "kind", "packed", "doc_ids", "n_pieces")
    return encoded.groupBy("block").cogroup(sequences.groupBy("block")).applyInArrow(_assemble(then), schema)


def _id_rows(doc_ids: list, ids: np.ndarray, ends: np.ndarray) -> pa.RecordBatch:
    return pa.record_batch([pa.array(doc_ids, pa.int64()), pa.ListArray.from_arrays(pa.array(ends.astype(np.int32)), pa.array(ids))], names=["doc_id", "ids"])


def encode(docs: DataFrame, path: str, pattern: str) -> DataFrame:
    """(doc_id, ids array<int>) of every row of docs."""
    return _assembled(docs, path, pattern, _id_rows, "doc_id long, ids array<int>")


def _join_bytes(table: pa.Array, ids: np.ndarray, ends: np.ndarray) -> tuple[bytes, np.ndarray]:
    """The table's bytes for all ids end to end, and where each row's begin and one more."""
    data, offsets = textvec.string_buffers(table.take(pa.array(ids)))
    return data.tobytes(), offsets[ends]


def decode(encoded: DataFrame, path: str) -> DataFrame:
    """(doc_id, data binary) of (doc_id, ids) rows: the bytes that the ids stand for."""

    def run(batches: Iterator[pa.RecordBatch]) -> Iterator[pa.RecordBatch]:
        table = pieces.token_bytes(path)
        for batch in batches:
            ids = batch.column(1)
            flat = ids.flatten().to_numpy(zero_copy_only=False)
            ends = np.concatenate([[0], np.cumsum(ids.value_lengths().fill_null(0).to_numpy(zero_copy_only=False))])
            raw, at = _join_bytes(table, flat, ends)
            yield pa.record_batch([batch.column(0), pa.array([raw[a:b] for a, b in zip(at[:-1], at[1:], strict=True)], pa.binary())], names=["doc_id", "data"])

    return encoded.select("doc_id", "ids").mapInArrow(run, "doc_id long, data binary")


def _digest(path: str, with_ids: bool):
    tables: dict = {}

    def then(doc_ids: list, ids: np.ndarray, ends: np.ndarray) -> pa.RecordBatch:
        if not tables:
            tables["bytes"] = pieces.token_bytes(path)
            tables["names"] = pa.array([b"%d " % k for k in range(len(tables["bytes"]))], pa.large_binary())
        out = []
        for table, cut in ((tables["names"], 1), (tables["bytes"], 0)):
            raw, at = _join_bytes(table, ids, ends)
            view = memoryview(raw)
            out.append([hashlib.sha256(view[a : max(a, b - cut)]).hexdigest() for a, b in zip(at[:-1].tolist(), at[1:].tolist(), strict=True)])
        columns = [pa.array(doc_ids, pa.int64()), pa.array(np.diff(ends), pa.int64()), pa.array(out[0], pa.string()), pa.array(out[1], pa.string())]
        if with_ids:
            columns.append(pa.ListArray.from_arrays(pa.array(ends.astype(np.int32)), pa.array(ids)))
        return pa.record_batch(columns, names=["doc_id", "n_tokens", "ids_sha256", "decoded_sha256", "ids"][: len(columns)])

    return then


def token_digest(docs: DataFrame, path: str, pattern: str, with_ids: bool = False) -> DataFrame:
    """(doc_id, n_tokens, ids_sha256, decoded_sha256, if asked for ids) of every row: encoded, decoded by the token-byte table, and hashed where they are."""
    schema = "doc_id long, n_tokens long, ids_sha256 string, decoded_sha256 string" + ", ids array<int>" * with_ids
    return _assembled(docs, path, pattern, _digest(path, with_ids), schema)
