"""Linkage of arriving records with Structured Streaming."""

from __future__ import annotations

from collections.abc import Iterator

import numpy as np
import pandas as pd
from pyspark.sql import DataFrame, SparkSession, Window
from pyspark.sql import functions as F
from pyspark.sql.streaming.state import GroupState, GroupStateTimeout

from linkforge.functions.normalize import FIELDS, STRIDE
from linkforge.operators.compact import embed
from linkforge.operators.linkage import block_keys, first_table
from linkforge.plans.rulelsh import BlockPlan
from linkforge.plans.rules import Rule, distance
from linkforge.plans.sizing import SizePlan
from linkforge.session import shared_path

EVENTS = "event_id long, ts timestamp, user_id long, event_type string, value double, props string"


def source(spark: SparkSession, kind: str = "parquet", path: str | None = None, schema: str | None = None, **options: str) -> DataFrame:
    """A stream of files (with an explicit schema), of the rate source, or of Kafka."""
    reader = spark.readStream.format(kind).options(**options)
    if kind in ("rate", "kafka"):
        return reader.load()
    stream = reader.schema(schema).load(path)
    # watermarks need instants: a time without a zone is taken in the session's
    return stream.withColumns({c: F.col(c).cast("timestamp") for c, t in stream.dtypes if t == "timestamp_ntz"})


def run(stream: DataFrame, mode: str = "append", label: str = "stream", checkpoint: str | None = None, out: str | None = None) -> DataFrame:
    """Run a stream over what there is now, to Parquet files below the shared folder, and read them. Started again with the
    same folders it goes on where it stopped."""
    spark = stream.sparkSession
    out, checkpoint = out or shared_path(spark, label), checkpoint or shared_path(spark, f"{label}-checkpoint")
    if mode == "append":
        query = stream.writeStream.format("parquet").option("path", out).option("checkpointLocation", checkpoint).outputMode("append").trigger(availableNow=True).start()
    else:
        # update and complete: each batch replaces the result, under its own number, so a repeated batch writes the same
        def replace(batch: DataFrame, number: int) -> None:
            batch.write.mode("overwrite").parquet(out)

        query = stream.writeStream.foreachBatch(replace).option("checkpointLocation", checkpoint).outputMode(mode).trigger(availableNow=True).start()
    query.awaitTermination()
    return spark.read.schema(stream.schema).parquet(out)


def probe(stream: DataFrame, index: DataFrame, plan: SizePlan, block: BlockPlan, rule: Rule, keep: tuple[str, ...] = ("id", "ts")) -> DataFrame:
    """(id_a, id_b, ts): matches of arriving records in a stored index of vectors. No state: a stream-static join."""
    n, masks = plan.words, block.tables()
    on = ["s", "l", *(f"k{w}" for w in range(n))]
    left = block_keys(index, masks).select(*on, F.col("id").alias("id_a"), *(F.col(f"v{w}").alias(f"a{w}") for w in range(n)))
    right = block_keys(embed(stream, plan, keep), masks).select(*on, F.col("id").alias("id_b"), "ts", *(F.col(f"v{w}").alias(f"b{w}") for w in range(n)))
    pairs = right.join(left, on).filter(first_table(masks)).filter(rule.to_column(plan))
    return pairs.select("id_a", "id_b", "ts")


def link_streams(left: DataFrame, right: DataFrame, key: str, within: str = "1 hour") -> DataFrame:
    """Pairs of two watermarked streams with equal key, right at most `within` after left; both states are bounded by it."""
    x = left.select(F.col("id").alias("id_a"), F.col("ts").alias("ts_a"), F.col(key).alias("key_a")).withWatermark("ts_a", within)
    y = right.select(F.col("id").alias("id_b"), F.col("ts").alias("ts_b"), F.col(key).alias("key_b")).withWatermark("ts_b", within)
    return x.join(y, F.expr(f"key_a = key_b and ts_b >= ts_a and ts_b <= ts_a + interval {within} and id_a != id_b"))


def late_rows(spark: SparkSession, stream: DataFrame, by: str, watermark: str = "1 hour", checkpoint: str | None = None) -> tuple[DataFrame, int]:
    """(counts by hour and `by`, rows that came later than the watermark allows and were dropped). One file a batch, in order of
    names, so that a batch can be late against those before it."""
    out = shared_path(spark, "late")
    counts = stream.withWatermark("ts", watermark).groupBy(F.window("ts", "1 hour").alias("w"), by).agg(F.count(F.lit(1)).alias("n")).select(F.col("w.start").alias("start"), by, "n")
    query = counts.writeStream.format("parquet").option("path", out).option("checkpointLocation", checkpoint or shared_path(spark, "late-checkpoint")).outputMode("append").trigger(availableNow=True).start()
    query.awaitTermination()
    dropped = sum(op["numRowsDroppedByWatermark"] for p in query.recentProgress for op in p["stateOperators"])
    return spark.read.schema(counts.schema).parquet(out), dropped


def dedup(stream: DataFrame, keys: list[str], within: str = "1 hour") -> DataFrame:
    """Resent records removed: the first of a key within the watermark's reach stays."""
    return stream.withWatermark("ts", within).dropDuplicatesWithinWatermark(keys)


def rates(stream: DataFrame, kind: str = "tumbling", by: str = "event_type", watermark: str = "1 hour") -> DataFrame:
    """Counts by tumbling (1 hour), sliding (2 hours each hour) or session (30 minutes' gap) windows."""
    w = {"tumbling": lambda: F.window("ts", "1 hour"), "sliding": lambda: F.window("ts", "2 hours", "1 hour"), "session": lambda: F.session_window("ts", "30 minutes")}[kind]()
    out = stream.withWatermark("ts", watermark).groupBy(w.alias("w"), by).agg(F.count(F.lit(1)).alias("n"))
    return out.select(F.col("w.start").cast("timestamp_ntz").alias("start"), F.col("w.end").cast("timestamp_ntz").alias("end"), by, "n")


def incremental_link(stream: DataFrame, plan: SizePlan, block: BlockPlan, theta: int, ttl_ms: int = 3_600_000) -> DataFrame:
    """(id_a, id_b): each arriving record is compared with those already in its buckets, then added to them.

    A pair is a record and an earlier one (by time, then id) at most ttl_ms of event time before; it comes out of the first table in
    which the two meet. A bucket's state is its records of the last ttl_ms; a batch is compared with it, and within itself, a block of
    rows at a time by array operations.
    """
    n, masks = plan.words, block.tables()
    keys = [f"k{w}" for w in range(n)]
    vs = [f"v{w}" for w in range(n)]
    rows = block_keys(embed(stream.withWatermark("ts", "1 hour"), plan, ("id", "ts")), masks)
    fields = ", ".join(["ids array<bigint>", "at array<bigint>", *(f"{v} array<bigint>" for v in vs)])
    tables = [(t.s, t.l, np.array(t.words, np.int64)) for t in masks]

    def step(key: tuple, frames: Iterator[pd.DataFrame], state: GroupState) -> Iterator[pd.DataFrame]:
        if state.hasTimedOut:
            state.remove()
            return
        held = np.array(list(state.get), np.int64) if state.exists else np.zeros((2 + n, 0), np.int64)
        new = pd.concat(list(frames))
        at = new["ts"].astype("datetime64[ns]").astype("int64") // 1_000_000
        fresh = np.stack([new["id"].to_numpy(np.int64), at.to_numpy(np.int64), *(new[c].to_numpy(np.int64) for c in vs)])
        fresh = fresh[:, np.lexsort((fresh[0], fresh[1]))]
        every = np.concatenate([held, fresh], axis=1)
        earlier = [m for s, t, m in tables if (s, t) < (key[0], key[1])]
        found = []
        for k in range(0, fresh.shape[1], 256):
            own = fresh[:, k : k + 256]
            x = own[2:, :, None] ^ every[2:, None, :]
            before = (every[1][None, :] < own[1][:, None]) | ((every[1][None, :] == own[1][:, None]) & (every[0][None, :] < own[0][:, None]))
            near = before & (every[1][None, :] >= own[1][:, None] - ttl_ms) & (np.bitwise_count(x).sum(axis=0) <= theta)
            for m in earlier:
                near &= ~((x & m[:, None, None]) == 0).all(axis=0)
            b, a = np.nonzero(near)
            found.append(np.stack([every[0][a], own[0][b]], axis=1))
        every = every[:, every[1] >= every[1].max() - ttl_ms]
        state.update(tuple(x.tolist() for x in every))
        last = int(every[1].max())
        state.setTimeoutTimestamp(max(last + ttl_ms, state.getCurrentWatermarkMs()) + 1)
        pairs = np.concatenate(found)
        yield pd.DataFrame({"id_a": pairs[:, 0], "id_b": pairs[:, 1]})

    return rows.groupBy("s", "l", *keys).applyInPandasWithState(step, "id_a long, id_b long", fields, "append", GroupStateTimeout.EventTimeTimeout)


def batch_link(rows: DataFrame, plan: SizePlan, block: BlockPlan, theta: int, ttl_ms: int = 3_600_000) -> DataFrame:
    """The pairs of incremental_link() over rows that are all there."""
    n, masks = plan.words, block.tables()
    on = ["s", "l", *(f"k{w}" for w in range(n))]
    v = block_keys(embed(rows.withColumn("at", F.unix_millis(F.col("ts").cast("timestamp"))), plan, ("id", "at")), masks)
    left = v.select(*on, F.col("id").alias("id_a"), F.col("at").alias("ta"), *(F.col(f"v{w}").alias(f"a{w}") for w in range(n)))
    right = v.select(*on, F.col("id").alias("id_b"), F.col("at").alias("tb"), *(F.col(f"v{w}").alias(f"b{w}") for w in range(n)))
    near = F.expr(f"ta >= tb - {ttl_ms} and (ta < tb or (ta = tb and id_a < id_b))")
    return left.join(right, on).filter(near & (distance(plan) <= theta)).filter(first_table(masks)).select("id_a", "id_b")


def registrations(events: DataFrame, records: DataFrame, n_docs: int) -> DataFrame:
    """Arriving records: each event carries the first record of a document."""
    first = records.filter(F.col("id") % STRIDE == 0).select((F.col("id") / STRIDE).cast("long").alias("doc"), *FIELDS)
    return events.withColumn("doc", F.col("event_id") % n_docs).join(first, "doc").select(F.col("event_id").alias("id"), "ts", "user_id", "event_type", *FIELDS)


def interval_pairs(rows: DataFrame, key: str, seconds: int = 3600) -> DataFrame:
    """Pairs of rows with equal key at most so long apart, the earlier first: an equi-join on key and hour bins, then the range."""
    t = F.unix_timestamp("ts")
    left = rows.select(F.col("id").alias("id_a"), F.col(key).alias("key"), t.alias("ta"))
    right = rows.select(F.col("id").alias("id_b"), F.col(key).alias("key"), t.alias("tb")).withColumn("bin", F.floor(F.col("tb") / seconds))
    left = left.withColumn("bin", F.explode(F.array(F.floor(F.col("ta") / seconds), F.floor(F.col("ta") / seconds) + 1)))
    return left.join(right, ["key", "bin"]).filter((F.col("tb") >= F.col("ta")) & (F.col("tb") <= F.col("ta") + seconds) & ((F.col("ta") < F.col("tb")) | (F.col("id_a") < F.col("id_b")))).select("id_a", "id_b")


def asof(rows: DataFrame, by: str) -> DataFrame:
    """(id, before): the latest earlier row of the same `by`, by one sort a group."""
    return rows.select("id", F.lag("id").over(Window.partitionBy(by).orderBy("ts", "id")).alias("before"))


def moving_count(rows: DataFrame, id_col: str, by: str, seconds: int, bin_seconds: int = 3600) -> DataFrame:
    """(id, n): rows of the same `by` in the `seconds` up to each row's time. n is a running count at the row's time less that before
    the window began, and a running count is one within a bin plus the sum of the bins before: no window holds more than a bin's rows,
    however few values `by` has."""
    t = F.unix_timestamp("ts")
    own = rows.select(F.col(id_col).alias("_id"), F.col(by).alias("_by"), t.alias("_t"), F.lit(1).alias("_w"), F.lit(1).alias("_sign"))
    start = rows.select(F.col(id_col).alias("_id"), F.col(by).alias("_by"), (t - seconds - 1).alias("_t"), F.lit(0).alias("_w"), F.lit(-1).alias("_sign"))
    both = own.unionByName(start).withColumn("_bin", F.floor(F.col("_t") / bin_seconds))
    within = both.withColumn("_in", F.sum("_w").over(Window.partitionBy("_by", "_bin").orderBy("_t").rangeBetween(Window.unboundedPreceding, 0)))
    bins = both.groupBy("_by", "_bin").agg(F.sum("_w").alias("_n"))
    # a row a bin and value of `by`
    before = bins.select("_by", "_bin", F.coalesce(F.sum("_n").over(Window.partitionBy("_by").orderBy("_bin").rowsBetween(Window.unboundedPreceding, -1)), F.lit(0)).alias("_before"))
    running = within.join(before, (within["_by"].eqNullSafe(before["_by"])) & (within["_bin"] == before["_bin"]))
    return running.groupBy(F.col("_id").alias(id_col)).agg(F.sum(F.col("_sign") * (F.col("_in") + F.col("_before"))).alias("n"))
