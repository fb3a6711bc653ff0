"""Token counts: documents' lengths in flat token files, found by a vectorised separator scan.

A flat token file is a run of little-endian unsigned 16-bit ids, documents one after another, each ended by
the separator id, with no index. A file is scanned in blocks of `block` ids, in parallel; a block's separators
are found by one vector comparison. A document may begin blocks before it ends: each block reports the ids
after its last separator, and a prefix scan over the block summaries (a row a block) carries them into the block
where the document ends, and numbers the documents of the file.

`write_flat` makes such files of documents, one a partition, next to a table of the documents' order.

Defined results: null text is empty and counts 0 tokens. Ids after the last separator of a file count as a
document that is `open`. An empty file or table gives no rows. Equal rows are documents of their own; a null
doc_id stays null. Other columns are not read.

The files are reached by pyarrow's file systems, so the folder's scheme must be one of theirs (file, hdfs with
libhdfs, s3, gs).
"""

from __future__ import annotations

import uuid
from collections.abc import Iterator

import numpy as np
import pyarrow as pa
from pyarrow import fs
from pyspark import TaskContext
from pyspark.sql import DataFrame, SparkSession, Window
from pyspark.sql import functions as F

from linkforge.llm import pieces, textvec
from linkforge.session import materialize, shared_path

#: Ids in a block of the scan: 4 MiB of file.
BLOCK = 1 << 21


def _opened(uri: str) -> tuple[fs.FileSystem, str]:
    return fs.FileSystem.from_uri(uri if "://" in uri or uri.startswith("file:") else f"file://{uri}")


def _write(folder: str, path: str, pattern: str, separator: int):
    def run(batches: Iterator[pa.RecordBatch]) -> Iterator[pa.RecordBatch]:
        number, at = TaskContext.get().partitionId(), 0
        cache = pieces.rank_cache(path, pattern)
        system, root = _opened(folder)
        name, temporary = f"{root}/tokens-{number:06d}.u16", f"{root}/.tokens-{number:06d}-{uuid.uuid4().hex}"
        with system.open_output_stream(temporary) as out:
            for batch in batches:
                for a, b, data, offsets in textvec.slices(batch.column(1)):
                    starts, ends, first = pieces.covering_pieces(data, offsets)
                    ids, pos = cache.ids(data, starts, ends)
                    out.write(np.insert(ids, pos[first][1:], separator).astype("<u2").tobytes())
                    n = b - a
                    yield pa.record_batch([pa.array([name.rpartition("/")[2]] * n), pa.array(np.arange(at, at + n)), batch.column(0).slice(a, n)], names=["file", "position", "doc_id"])
                    at += n
        # a second attempt of the task writes the same bytes under the same name
        system.move(temporary, name)

    return run


def write_flat(docs: DataFrame, folder: str, path: str, pattern: str, separator: int) -> DataFrame:
    """Write a flat file a partition; (file, position, doc_id) tells which document is where."""
    system, root = _opened(folder)
    system.create_dir(root, recursive=True)
    texts = docs.select(F.col("doc_id").cast("long").alias("doc_id"), F.col("text").cast("string").alias("text"))
    return materialize(texts.mapInArrow(_write(folder, path, pattern, separator), "file string, position long, doc_id long"), "flat-order")


def _scan(separator: int):
    def run(batches: Iterator[pa.RecordBatch]) -> Iterator[pa.RecordBatch]:
        for batch in batches:
            for folder, file, block, size in zip(*(c.to_pylist() for c in batch.columns), strict=True):
                system, root = _opened(folder)
                with system.open_input_file(f"{root}/{file}") as f:
                    ids = np.frombuffer(f.read_at(2 * size, 2 * block * size), "<u2")
                found = np.flatnonzero(ids == separator)
                # lengths of the documents that end here; the first lacks what earlier blocks hold of it
                lengths = np.diff(np.concatenate([[-1], found])) - 1
                tail = len(ids) - (int(found[-1]) + 1 if len(found) else 0)
                yield pa.record_batch([pa.array([file]), pa.array([block], pa.int64()), pa.array([tail], pa.int64()), pa.array([lengths], pa.list_(pa.int64()))], names=["file", "block", "tail", "lengths"])

    return run


def count_flat(spark: SparkSession, folder: str, separator: int, block: int = BLOCK) -> DataFrame:
    """(file, position, n_tokens, open) of every document of the folder's flat files."""
    system, root = _opened(folder)
    files = [x for x in system.get_file_info(fs.FileSelector(root)) if x.base_name.endswith(".u16")]
    listed = spark.createDataFrame([(folder, x.base_name, x.size) for x in files], "folder string, file string, bytes long")
    blocks = listed.filter("bytes > 1").select("folder", "file", F.explode(F.sequence(F.lit(0).cast("long"), F.floor((F.col("bytes") - 1) / (2 * block)))).alias("block"), F.lit(block).alias("size"))
    summaries = materialize(blocks.repartition("file", "block").mapInArrow(_scan(separator), "file string, block long, tail long, lengths array<long>"), "blocks")
    # the prefix scan: a row a block. `run` numbers the stretches of blocks from one that has a separator to the next
    by_file = Window.partitionBy("file").orderBy("block")
    before = by_file.rowsBetween(Window.unboundedPreceding, -1)
    small = summaries.select("file", "block", "tail", F.size("lengths").alias("n"))
    small = small.withColumn("first", F.coalesce(F.sum("n").over(before), F.lit(0))).withColumn("run", F.coalesce(F.sum((F.col("n") > 0).cast("int")).over(before), F.lit(0)))
    in_run = Window.partitionBy("file", "run").orderBy("block")
    # in a stretch the first block's tail and the whole blocks after it add up; that first block itself belongs to the stretch before
    small = small.withColumn("ends", (F.col("n") > 0).cast("int")).withColumn("after", F.col("run") + F.col("ends"))
    tails = small.select("file", "block", F.col("after").alias("run"), "tail")
    grown = tails.withColumn("sum", F.sum("tail").over(in_run)).select("file", F.col("block").alias("block"), "sum")
    carried = grown.select("file", (F.col("block") + 1).alias("block"), F.col("sum").alias("carry"))
    placed = small.join(carried, ["file", "block"], "left").select("file", "block", "first", F.coalesce("carry", F.lit(0)).alias("carry"))
    ended = (
        summaries.join(placed, ["file", "block"])
        .select("file", "first", "carry", F.posexplode("lengths").alias("k", "length"))
        .select("file", (F.col("first") + F.col("k")).cast("long").alias("position"), (F.col("length") + F.when(F.col("k") == 0, F.col("carry")).otherwise(0)).alias("n_tokens"), F.lit(False).alias("open"))
    )
    rest = grown.groupBy("file").agg(F.max_by("sum", "block").alias("n_tokens")).join(small.groupBy("file").agg(F.sum("n").alias("position")), "file").filter("n_tokens > 0")
    return ended.unionByName(rest.select("file", "position", "n_tokens", F.lit(True).alias("open")))


def document_counts(docs: DataFrame, path: str, pattern: str, separator: int) -> DataFrame:
    """(doc_id, file, position, n_tokens) of every row: written as flat files below the shared folder, and counted there."""
    spark = docs.sparkSession
    folder = shared_path(spark, "flat-tokens")
    order = write_flat(docs, folder, path, pattern, separator)
    return order.join(count_flat(spark, folder, separator).drop("open"), ["file", "position"]).select("doc_id", "file", "position", "n_tokens")
