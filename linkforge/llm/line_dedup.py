"""Line dedup: lines that many documents hold stay only in the largest doc_id that holds them.

A line's key is the line without [\\x20\\x09-\\x0D] at its ends, A-Z lower-cased. Keys of at least
min_chars code points in at least min_docs documents lose every line but those of the largest doc_id.

The plan: (128-bit key hash, doc_id, line number) of long lines are written once, range-partitioned by all
three (so a line that a third of the documents hold spreads over many tasks), and streamed in that order,
documents descending. The first document of a run keeps the line; later ones lose it once min_docs have come.
A run that reaches over a partition's edge is left open: its rows go out unresolved together with one summary
a partition edge, and the summaries (two a partition at most, whatever the data) are stitched and joined back.
Each document gets a zlib-compressed bitmap of the lines it keeps; documents that lose nothing get none.

Defined results: null or empty text is one empty line. Short lines and lines in few documents stay. Rows
that share a doc_id count as one document where holders of a line are counted or the largest is sought, but each keeps
and loses lines of its own: bitmaps go by doc_id and the text's hash. A null doc_id is ordered below every other and is
itself one document. An empty table gives an empty result. Other columns are not read.
"""

from __future__ import annotations

import hashlib
import zlib
from collections.abc import Iterator

import numpy as np
import pandas as pd
import pyarrow as pa
from pyspark import TaskContext
from pyspark.sql import Column, DataFrame
from pyspark.sql import functions as F
from pyspark.sql import types as T

from linkforge.session import materialize

SPACES = " \t\n\x0b\x0c\r"
CAPITALS = "ABCDEFGHIJKLMNOPQRSTUVWXYZ"
SMALL = "abcdefghijklmnopqrstuvwxyz"
#: Stands for a null doc_id.
NO_ID = -(1 << 63)


def line_key(line: Column) -> Column:
    return F.translate(F.btrim(line, F.lit(SPACES)), CAPITALS, SMALL)


def _long_lines(docs: DataFrame, min_chars: int) -> DataFrame:
    """(h1, h2, doc_id, line, own) of the lines whose key is long enough; own is the hash of the row's text."""
    lines = docs.select("doc_id", F.xxhash64("text").alias("own"), F.posexplode(F.split("text", "\n", -1)).alias("line", "text")).filter(F.length("text") >= min_chars)
    keyed = lines.select("doc_id", "line", "own", line_key(F.col("text")).alias("key")).filter(F.length("key") >= min_chars)
    return keyed.select(F.xxhash64("key").alias("h1"), F.xxhash64(F.lit(7), "key").alias("h2"), "doc_id", "line", "own")


_OUT = "kind byte, h1 long, h2 long, doc_id long, line int, own long, part int, last_doc long, n_docs long, spans boolean"
#: A line's number and the hash of the text it is in.
_LINE = np.dtype([("line", np.int32), ("own", np.int64)])


def _stream(min_docs: int):
    """Reads one partition in order; kind 0: a line to drop, 1: a line of an open run, 2: a summary of an open run.

    For an open run, doc_id and last_doc are its first and last document here, n_docs its documents here.
    """

    def rows(kind: int, h: tuple[int, int], docs, lines, part: int, last: int = 0, n: int = 0, spans: bool = False) -> pa.RecordBatch:
        size = len(docs)
        fill = lambda v, t: pa.array(np.full(size, v, dtype=t))
        return pa.record_batch([fill(kind, np.int8), fill(h[0], np.int64), fill(h[1], np.int64), pa.array(docs), pa.array(lines["line"].copy()), pa.array(lines["own"].copy()), fill(part, np.int32), fill(last, np.int64), fill(n, np.int64), fill(spans, bool)], names=["kind", "h1", "h2", "doc_id", "line", "own", "part", "last_doc", "n_docs", "spans"])

    def run(batches: Iterator[pa.RecordBatch]) -> Iterator[pa.RecordBatch]:
        part = TaskContext.get().partitionId()
        held: list[pa.RecordBatch] = []
        first_run, carry = True, None

        def open_run(h, docs, lines):
            """Rows of a run at the partition's edge, a piece at a time."""
            return rows(1, h, docs, lines, part)

        # a run that may go on in the next batch: (h1, h2), its first and last doc, its count, rows not sent yet
        for batch in batches:
            h1, h2, doc, number, own = (c.to_numpy(zero_copy_only=False) for c in batch.columns)
            line = np.empty(len(number), _LINE)
            line["line"], line["own"] = number, own
            if not len(h1):
                continue
            cut = np.flatnonzero(np.concatenate([[True], (h1[1:] != h1[:-1]) | (h2[1:] != h2[:-1])]))
            ends = np.append(cut[1:], len(h1))
            # runs of one row that cannot touch an edge need no look
            for a, b in zip(cut.tolist(), ends.tolist(), strict=True):
                h = (int(h1[a]), int(h2[a]))
                if carry is not None and carry["h"] != h:
                    held += _close(carry, min_docs, part, rows, first_run)
                    first_run, carry = False, None
                if carry is None:
                    if not first_run and b < len(h1):  # whole within the batch, and within the partition
                        if b - a >= min_docs:
                            d = doc[a:b]
                            if 1 + np.count_nonzero(d[1:] != d[:-1]) >= min_docs:
                                lose = d != d[0]
                                held.append(rows(0, h, d[lose], line[a:b][lose], part))
                        continue
                    carry = {"h": h, "first": int(doc[a]), "last": int(doc[a]), "n": 1, "docs": [doc[a:b]], "lines": [line[a:b]], "out": []}
                    carry["n"] += int(np.count_nonzero(doc[a + 1 : b] != doc[a : b - 1]))
                else:
                    carry["n"] += int(doc[a] != carry["last"]) + int(np.count_nonzero(doc[a + 1 : b] != doc[a : b - 1]))
                    carry["docs"].append(doc[a:b])
                    carry["lines"].append(line[a:b])
                carry["last"] = int(doc[b - 1])
                if first_run or carry["n"] >= min_docs and not first_run:
                    # what is known, or left open, need not be held
                    if first_run:
                        held += [open_run(h, d, x) for d, x in zip(carry["docs"], carry["lines"], strict=True)]
                    else:
                        for d, x in zip(carry["docs"], carry["lines"], strict=True):
                            lose = d != carry["first"]
                            if lose.any():
                                held.append(rows(0, h, d[lose], x[lose], part))
                        carry["sent"] = True
                    carry["docs"], carry["lines"] = [], []
            if held:
                yield from _joined(held)
                held = []
        if carry is not None:
            # the last run may go on in the next partition: its rows here stay open unless they are dropped already
            held += [open_run(carry["h"], d, x) for d, x in zip(carry["docs"], carry["lines"], strict=True)]
            held.append(rows(2, carry["h"], np.array([carry["first"]]), np.zeros(1, _LINE), part, carry["last"], carry["n"], bool(first_run)))
        yield from _joined(held)

    return run


def _joined(held: list[pa.RecordBatch]) -> Iterator[pa.RecordBatch]:
    if held:
        yield from pa.Table.from_batches(held).combine_chunks().to_batches()


def _close(carry: dict, min_docs: int, part: int, rows, first_run: bool) -> list[pa.RecordBatch]:
    """What a run that ends within the partition gives."""
    if first_run:
        return [rows(2, carry["h"], np.array([carry["first"]]), np.zeros(1, _LINE), part, carry["last"], carry["n"], False)]
    out = []
    if carry["n"] >= min_docs:
        for d, x in zip(carry["docs"], carry["lines"], strict=True):
            lose = d != carry["first"]
            if lose.any():
                out.append(rows(0, carry["h"], d[lose], x[lose], part))
    return out


def dropped_lines(docs: DataFrame, min_chars: int = 40, min_docs: int = 5) -> DataFrame:
    """(doc_id, own, line) of the lines to drop, own being the hash of the row's text; doc_id NO_ID stands for null."""
    texts = docs.select(F.coalesce(F.col("doc_id").cast("long"), F.lit(NO_ID)).alias("doc_id"), F.coalesce(F.col("text").cast("string"), F.lit("")).alias("text"))
    lines = materialize(_long_lines(texts, min_chars), "lines")
    order = [F.col("h1"), F.col("h2"), F.col("doc_id").desc(), F.col("line")]
    streamed = materialize(lines.repartitionByRange(*order).sortWithinPartitions(*order).mapInArrow(_stream(min_docs), _OUT), "line-runs")
    # two summaries a partition at most; a document on both sides of an edge counts once
    edges: dict[tuple[int, int], list] = {}
    for r in streamed.filter("kind = 2").orderBy("part").toLocalIterator():
        e = edges.setdefault((r["h1"], r["h2"]), [r["doc_id"], None, 0])
        e[2] += r["n_docs"] - (e[1] == r["doc_id"])
        e[1] = r["last_doc"]
    found = [(h1, h2, first) for (h1, h2), (first, _, n) in edges.items() if n >= min_docs]
    stitched = docs.sparkSession.createDataFrame(found, "h1 long, h2 long, first long")
    opened = streamed.filter("kind = 1").join(F.broadcast(stitched), ["h1", "h2"]).filter("doc_id != first")
    return streamed.filter("kind = 0").select("doc_id", "own", "line").unionByName(opened.select("doc_id", "own", "line"))


def pack_bitmap(lines: np.ndarray) -> bytes:
    """A compressed bitmap, a bit a line up to the last one dropped: 1 keeps, 0 drops; lines beyond it are kept."""
    keep = np.ones((int(lines.max()) // 8 + 1) * 8, dtype=bool)
    keep[lines] = False
    return zlib.compress(np.packbits(keep, bitorder="little").tobytes(), 6)


def unpack_bitmap(packed: bytes, n_lines: int) -> np.ndarray:
    keep = np.ones(n_lines, dtype=bool)
    if packed:
        bits = np.unpackbits(np.frombuffer(zlib.decompress(packed), np.uint8), bitorder="little").astype(bool)[:n_lines]
        keep[: len(bits)] = bits
    return keep


def _bitmaps(batches: Iterator[pa.RecordBatch]) -> Iterator[pa.RecordBatch]:
    row, lines = None, []
    for batch in batches:
        rows, packed = [], []
        for *r, x in zip(*(batch.column(k).to_pylist() for k in range(3)), strict=True):
            if r != row:
                if lines:
                    rows.append(row)
                    packed.append(pack_bitmap(np.array(lines)))
                row, lines = r, []
            lines.append(x)
        yield _bitmap_rows(rows, packed)
    if lines:
        yield _bitmap_rows([row], [pack_bitmap(np.array(lines))])


def _bitmap_rows(rows: list[list[int]], packed: list[bytes]) -> pa.RecordBatch:
    return pa.record_batch([pa.array([r[0] for r in rows], pa.int64()), pa.array([r[1] for r in rows], pa.int64()), pa.array(packed, pa.binary())], names=["doc_id", "own", "keep_bitmap"])


def keep_bitmaps(docs: DataFrame, min_chars: int = 40, min_docs: int = 5) -> DataFrame:
    """(doc_id, own, keep_bitmap) of the rows that lose lines, own being the hash of the row's text; a null doc_id is NO_ID here."""
    keys = ["doc_id", "own"]
    return dropped_lines(docs, min_chars, min_docs).repartition(*keys).sortWithinPartitions(*keys, "line").mapInArrow(_bitmaps, "doc_id long, own long, keep_bitmap binary")


@F.pandas_udf(T.StringType())
def apply_bitmap(text: pd.Series, packed: pd.Series) -> pd.Series:
    """The kept lines of texts that have a bitmap; null where there is none."""

    def kept(t, p):
        if p is None:
            return None
        lines = t.split("\n")
        keep = unpack_bitmap(p, len(lines))
        return "\n".join(x for x, k in zip(lines, keep, strict=True) if k)

    return pd.Series([kept(t, p) for t, p in zip(text, packed, strict=True)], dtype=object)


def with_kept_text(docs: DataFrame, min_chars: int = 40, min_docs: int = 5) -> DataFrame:
    """Every row of docs with all its columns in _row, its whole text, keep_bitmap, and kept_text."""
    bitmaps = materialize(keep_bitmaps(docs, min_chars, min_docs), "bitmaps").withColumnsRenamed({"doc_id": "_doc", "own": "_text"})
    rows = docs.select(F.struct("*").alias("_row"), F.coalesce(F.col("text").cast("string"), F.lit("")).alias("text"), F.coalesce(F.col("doc_id").cast("long"), F.lit(NO_ID)).alias("_id")).withColumn("_own", F.xxhash64("text"))
    joined = rows.join(bitmaps.hint("shuffle_hash"), (F.col("_id") == F.col("_doc")) & (F.col("_own") == F.col("_text")), "left").drop("_id", "_doc", "_own", "_text")
    some = F.col("keep_bitmap").isNotNull()
    return joined.withColumn("_cut", apply_bitmap(F.when(some, F.col("text")), F.col("keep_bitmap"))).withColumn("kept_text", F.coalesce("_cut", "text")).drop("_cut")


def line_digest(docs: DataFrame, min_chars: int = 40, min_docs: int = 5) -> DataFrame:
    """(doc_id, n_lines, n_dropped, kept_sha256, keep_bitmap) of every row."""
    lines = lambda c: F.length(c) - F.length(F.replace(c, F.lit("\n"), F.lit(""))) + 1
    rows = with_kept_text(docs, min_chars, min_docs).withColumn("n_lines", lines(F.col("text")).cast("long"))
    # a text of which no line is left is empty and has none, not one empty line
    left = F.when(F.col("keep_bitmap").isNull(), F.col("n_lines")).otherwise(kept_lines(F.col("keep_bitmap"), F.col("n_lines")))
    return rows.select(F.col("_row.doc_id").alias("doc_id"), "n_lines", (F.col("n_lines") - left).alias("n_dropped"), F.sha2("kept_text", 256).alias("kept_sha256"), "keep_bitmap")


@F.pandas_udf(T.LongType())
def kept_lines(packed: pd.Series, n: pd.Series) -> pd.Series:
    return pd.Series([0 if p is None else int(unpack_bitmap(p, int(k)).sum()) for p, k in zip(packed, n, strict=True)])


def drop_shared_lines(docs: DataFrame, min_chars: int = 40, min_docs: int = 5) -> DataFrame:
    """docs with the shared lines cut from text; other columns as they were."""
    names = docs.columns
    out = with_kept_text(docs, min_chars, min_docs)
    return out.select(*(F.when(F.col("_row.text").isNull(), F.lit(None).cast("string")).otherwise(F.col("kept_text")).alias("text") if c == "text" else F.col("_row")[c].alias(c) for c in names))


def brute_force(rows: list[tuple[int, str | None]], min_chars: int = 40, min_docs: int = 5) -> dict[int, tuple[int, int, str]]:
    """doc_id: (n_lines, n_dropped, kept_sha256), for tests."""
    low = str.maketrans(CAPITALS, SMALL)
    key = lambda x: x.strip(SPACES).translate(low)
    holders: dict[str, set[int]] = {}
    for i, t in rows:
        for x in (t or "").split("\n"):
            if len(key(x)) >= min_chars:
                holders.setdefault(key(x), set()).add(i)
    out = {}
    for i, t in rows:
        lines = (t or "").split("\n")
        keep = [x for x in lines if not (len(h := holders.get(key(x), ())) >= min_docs and i != max(h))]
        out[i] = (len(lines), len(lines) - len(keep), hashlib.sha256("\n".join(keep).encode()).hexdigest())
    return out
