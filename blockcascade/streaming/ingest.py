"""Streams into the block store, and streaming measures of the codec.

Every micro-batch is cut into blocks of its own (short last blocks are allowed), so sealed blocks are never rewritten.
Rows that come later than the watermark allows go to blocks of their own (`late=true`); others to those of the batch
they arrive in.
"""

from __future__ import annotations

from pyspark.sql import DataFrame, SparkSession
from pyspark.sql import functions as F
from pyspark.sql.streaming.stateful_processor import StatefulProcessor, StatefulProcessorHandle
from pyspark.sql.streaming.query import StreamingQuery

from blockcascade.functions.codec import encode_cell
from blockcascade.operators.relational import decimal_exponent
from blockcascade.sources import store


def encode_stream(stream: DataFrame, path: str, checkpoint: str, spec: store.BlockSpec = store.BlockSpec(), unique: str | None = None, event_time: str | None = None, delay: str = "1 hour") -> StreamingQuery:
    """Each batch as a block table of its own under path/batch=<id>; a replayed batch overwrites its own folder.

    With unique and event_time, repeats within the watermark are dropped (rows later than that as well: that is
    Spark's deduplication). With event_time alone, rows that are later than `delay` behind the newest row of all
    batches before go to blocks marked late.
    """
    if unique and event_time:
        stream = stream.withWatermark(event_time, delay).dropDuplicatesWithinWatermark([unique])
    marks = f"{path}/_newest"

    def write(df: DataFrame, batch: int) -> None:
        late = F.lit(False)
        if event_time and not unique:
            df = df.persist()
            newest = df.agg(F.max(event_time)).first()[0]
            before = _newest(df.sparkSession, marks, batch)
            if before is not None:
                late = F.coalesce(F.col(event_time) < F.lit(before) - F.expr(f"INTERVAL {delay}"), F.lit(False))
            if newest is not None:
                df.sparkSession.createDataFrame([(newest,)], df.select(F.col(event_time).alias("newest")).schema).write.mode("overwrite").parquet(f"{marks}/batch={batch}")
        for flag in (False, True) if event_time and not unique else (False,):
            blocks = store.encode_blocks(df.where(late == flag) if event_time and not unique else df, spec)
            blocks.write.mode("overwrite").option("compression", "uncompressed").parquet(f"{path}/batch={batch}/late={str(flag).lower()}")
        if event_time and not unique:
            df.unpersist()

    return stream.writeStream.foreachBatch(write).option("checkpointLocation", checkpoint).trigger(availableNow=True).start()


def _newest(spark: SparkSession, marks: str, batch: int):
    """The newest event time of the batches before this one, from the marks that they left; None without any."""
    if not batch:
        return None
    found = spark.read.parquet(marks).where(F.col("batch") < batch).agg(F.max("newest")).first()  # a row a batch
    return found[0]


def stored_stats(spark: SparkSession, path: str) -> DataFrame:
    """Statistics of all blocks that a stream has written."""
    return spark.read.parquet(path).select("batch", F.col("late").cast("boolean").alias("late"), "file_key", "block_id", "n_rows", F.inline("stats"))


def codec_metrics(stream: DataFrame, window: str = "1 day", slide: str | None = None, session_gap: str | None = None, delay: str = "1 hour") -> DataFrame:
    """Rows and decimal patches by window and event type (tumbling, sliding, or by sessions of a user)."""
    timed = stream.withWatermark("ts", delay).withColumn("patch", (decimal_exponent("value") == 23).cast("long"))
    if session_gap:
        return timed.groupBy(F.session_window("ts", session_gap).alias("w"), "user_id").agg(F.count("*").alias("n"), F.sum("patch").alias("n_patches"))
    w = F.window("ts", window, slide) if slide else F.window("ts", window)
    return timed.groupBy(w.alias("w"), "event_type").agg(F.count("*").alias("n"), F.sum("patch").alias("n_patches"), F.max("value").alias("max_value"))


def drift(stored: DataFrame, column: str) -> DataFrame:
    """Batches whose blocks of a column chose another scheme than most blocks of the batches before: (batch, scheme, n_blocks, usual).

    stored is `stored_stats`; the usual scheme is the commonest one up to the batch before, the first of equals by name.
    """
    own = stored.where(F.col("column") == column).groupBy("batch", "scheme").agg(F.count("*").alias("n_blocks"))
    before = own.select(F.col("batch").alias("b0"), F.col("scheme").alias("s0"), F.col("n_blocks").alias("k0"))
    past = own.select("batch").distinct().join(before, F.col("b0") < F.col("batch")).groupBy("batch", "s0").agg(F.sum("k0").alias("k"))
    usual = past.groupBy("batch").agg(F.min(F.struct((-F.col("k")).alias("k"), F.col("s0").alias("usual"))).alias("m")).select("batch", "m.usual")
    return own.join(usual, "batch").where(F.col("scheme") != F.col("usual"))


def range_drift(stream: DataFrame, facts: DataFrame, column: str, window: str = "1 day") -> DataFrame:
    """Windows whose values leave the range that the stored blocks of a column have."""
    known = facts.where(F.col("column") == column).agg(F.min("min_num").alias("lo"), F.max("max_num").alias("hi"))
    seen = stream.withWatermark("ts", "1 hour").groupBy(F.window("ts", window).alias("w")).agg(F.min(column).alias("a"), F.max(column).alias("b"))
    return seen.join(F.broadcast(known), (F.col("a") < F.col("lo")) | (F.col("b") > F.col("hi")))


class BlockFiller(StatefulProcessor):
    """Holds the values of a key until a block is full, then emits it encoded; a timer empties what is left.

    The timer runs by the clock, or, with event_time, by the watermark: it is due wait_ms after the newest value held.
    """

    def __init__(self, rows: int = 64_000, wait_ms: int = 60_000, event_time: bool = False):
        self.rows, self.wait_ms, self.event_time = rows, wait_ms, event_time

    def init(self, handle: StatefulProcessorHandle) -> None:
        self.handle = handle
        self.held = handle.getListState("held", "value double")
        self.count = handle.getValueState("count", "n long, until long")  # values held, and when the timer is set for

    def _emit(self, key, values: list[float]):
        import pandas as pd
        import pyarrow as pa

        return pd.DataFrame({"key": [key[0]], "n": [len(values)], "cell": [encode_cell(pa.array(values, pa.float64()))]})

    def _due(self, newest: int, until: int, timerValues) -> int:
        """When the timer is due; a time that the watermark has passed already is due just after it."""
        if not self.event_time:
            return timerValues.getCurrentProcessingTimeInMs() + self.wait_ms
        return max(newest + self.wait_ms, until, timerValues.getCurrentWatermarkInMs() + 1)

    def handleInputRows(self, key, rows, timerValues):
        """New values are appended; what is held is read and written anew only when a block is full."""
        new, newest = [], 0
        for pdf in rows:
            new += pdf["value"].tolist()
            if self.event_time:
                newest = max(newest, int(pdf["at"].max()))
        held, until = self.count.get() if self.count.exists() else (0, 0)
        if until:
            self.handle.deleteTimer(until)
        if held + len(new) >= self.rows:
            values = [r[0] for r in self.held.get()] + new
            while len(values) >= self.rows:
                yield self._emit(key, values[: self.rows])
                values = values[self.rows :]
            self.held.clear()
            new, held = values, 0
        if new:
            self.held.appendList([(v,) for v in new])
        if held + len(new):
            until = self._due(newest, until, timerValues)
            self.handle.registerTimer(until)
        else:
            until = 0
        self.count.update((held + len(new), until))

    def handleExpiredTimer(self, key, timerValues, expiredTimerInfo):
        values = [r[0] for r in self.held.get()]
        self.held.clear()
        self.count.update((0, 0))
        if values:
            yield self._emit(key, values)

    def close(self) -> None:
        pass


def block_filler(stream: DataFrame, key: str, rows: int = 64_000, event_time: str | None = None, delay: str = "1 hour", wait_ms: int = 60_000) -> DataFrame:
    """(key, n, cell): full blocks of `value` by key, kept across batches (needs the RocksDB state store).

    By event_time, a key's rest comes out once the watermark is wait_ms past its newest value; this ends under availableNow,
    and what is not due by then stays in the state for the next run on the same checkpoint. Without it the rest comes out by
    the clock, and Spark always holds another batch to be due: such a stream needs a lasting trigger, as availableNow never
    ends. Late rows are kept in both: the filler sees their times as plain numbers, which Spark does not filter by.
    """
    mode, timed = "ProcessingTime", stream.select(F.col(key).alias("key"), F.col("value").cast("double").alias("value"))
    if event_time:
        mode, timed = "EventTime", stream.withWatermark(event_time, delay).select(F.col(key).alias("key"), F.col("value").cast("double").alias("value"), F.coalesce(F.unix_millis(event_time), F.lit(0).cast("long")).alias("at"))
    return timed.groupBy("key").transformWithStateInPandas(BlockFiller(rows, wait_ms, bool(event_time)), outputStructType="key string, n long, cell binary", outputMode="Append", timeMode=mode)
