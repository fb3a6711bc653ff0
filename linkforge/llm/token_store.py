"""Token-ID output: ORC files of token ids in ascending doc_id order.

Texts are range-partitioned and sorted by doc_id, encoded in that order, and written as ORC: integers are
run-length encoded, stripes can be read in parallel, row indexes and a Bloom filter on doc_id let a reader skip
stripes and row groups. Each row holds its file's number and the ids before it in that file, so the position of
a document in the whole stream is one addition to a table of file totals.

The encoder is the tokenizers library; distinct pieces are encoded once a process (see pieces.py). Every
document ends with `end_id`.

Defined results: null text is empty and has just the end id. Null doc_ids come first. Rows of one doc_id stay
together in any order. An empty table gives an empty result. Other columns are not written.
"""

from __future__ import annotations

import zlib
from collections.abc import Iterator

import numpy as np
import pyarrow as pa
from pyspark import TaskContext
from pyspark.sql import DataFrame, SparkSession
from pyspark.sql import functions as F

from linkforge.llm import pieces, textvec
from linkforge.session import shared_path

SCHEMA = "doc_id long, file_no int, before long, n_ids int, ids array<int>"
ORC_OPTIONS = {"orc.bloom.filter.columns": "doc_id", "orc.bloom.filter.fpp": "0.01", "orc.row.index.stride": "10000", "orc.stripe.size": str(64 << 20), "compression": "zstd"}


def _encode(path: str, end_id: int):
    def run(batches: Iterator[pa.RecordBatch]) -> Iterator[pa.RecordBatch]:
        cache, number, before = pieces.file_cache(path), TaskContext.get().partitionId(), 0
        for batch in batches:
            for at, to, data, offsets in textvec.slices(batch.column(1)):
                starts, ends, first = pieces.blank_separated_pieces(data, offsets)
                ids, pos = cache.ids(data, starts, ends)
                cut = pos[first]
                n = to - at
                # one more place after each text's ids, for the end id
                out = np.insert(ids, cut[1:], end_id)
                cut = cut + np.arange(n + 1)
                yield pa.record_batch(
                    [batch.column(0).slice(at, n), pa.array(np.full(n, number, np.int32)), pa.array(before + cut[:-1]), pa.array(np.diff(cut).astype(np.int32)), pa.ListArray.from_arrays(pa.array(cut.astype(np.int32)), pa.array(out.astype(np.int32)))],
                    names=["doc_id", "file_no", "before", "n_ids", "ids"],
                )
                before += int(cut[-1])

    return run


def encode_sorted(docs: DataFrame, path: str, end_id: int) -> DataFrame:
    """(doc_id, file_no, before, n_ids, ids) in ascending doc_id order; a partition is a file to be."""
    texts = docs.select(F.col("doc_id").cast("long").alias("doc_id"), F.col("text").cast("string").alias("text"))
    return texts.repartitionByRange("doc_id").sortWithinPartitions("doc_id").mapInArrow(_encode(path, end_id), SCHEMA)


def write_tokens(docs: DataFrame, out: str, path: str, end_id: int) -> None:
    encode_sorted(docs, path, end_id).write.options(**ORC_OPTIONS).orc(out)


def read_tokens(spark: SparkSession, path: str) -> DataFrame:
    """(doc_id, file_no, before, n_ids, ids) of written files; a filter on doc_id skips stripes by statistics and Bloom filters."""
    return spark.read.schema(SCHEMA).orc(path)


def _checks(batches: Iterator[pa.RecordBatch]) -> Iterator[pa.RecordBatch]:
    for batch in batches:
        ids = batch.column(4)
        flat = ids.flatten().to_numpy(zero_copy_only=False).astype("<u4")
        ends = np.concatenate([[0], np.cumsum(ids.value_lengths().to_numpy(zero_copy_only=False))])
        view = memoryview(flat.tobytes())
        crc = [zlib.crc32(view[4 * a : 4 * b]) for a, b in zip(ends[:-1].tolist(), ends[1:].tolist(), strict=True)]
        yield pa.record_batch([*batch.columns[:3], pa.array(np.diff(ends)), pa.array(crc, pa.int64())], names=["doc_id", "file_no", "before", "n_tokens", "ids_crc32"])


def stored_digest(tokens: DataFrame) -> DataFrame:
    """(doc_id, start, n_tokens, ids_crc32) of rows that read_tokens() gives."""
    read = tokens.mapInArrow(_checks, "doc_id long, file_no int, before long, n_tokens long, ids_crc32 long")
    # a row a file, as many as were written: their running sum is taken here
    totals = tokens.groupBy("file_no").agg(F.max(F.col("before") + F.col("n_ids")).alias("n")).orderBy("file_no").collect()
    sums = np.concatenate([[0], np.cumsum([r["n"] for r in totals])]).tolist()
    begins = tokens.sparkSession.createDataFrame([(r["file_no"], s) for r, s in zip(totals, sums, strict=False)], "file_no int, begins long")
    return read.join(F.broadcast(begins), "file_no").select("doc_id", (F.col("begins") + F.col("before")).alias("start"), "n_tokens", "ids_crc32")


def round_trip(docs: DataFrame, path: str, end_id: int) -> DataFrame:
    """Write docs below the shared folder and digest what is read back."""
    spark = docs.sparkSession
    out = shared_path(spark, "tokens")
    write_tokens(docs, out, path, end_id)
    return stored_digest(read_tokens(spark, out))
