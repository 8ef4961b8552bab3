"""The streaming model on Structured Streaming: ranks of windows as their events arrive, and live window counts."""

from __future__ import annotations

from pyspark.sql import DataFrame, SparkSession
from pyspark.sql import functions as F
from pyspark.sql.streaming import StatefulProcessor

from chronorank.operators.grid import WindowGrid
from chronorank.operators.kernel_rel import rank_lanes, unpack_lanes
from chronorank.sources.tables import pin, unpin, write_ranks


class LiveRanker:
    """What the model keeps between micro-batches: the live pairs' events, the last vector, the next window to close.

    All of it is written to ``state`` in the shared folder with every micro-batch, named by its epoch, so that a restart
    goes on where the stream's checkpoint does: an epoch that is repeated begins again from the state before it, and
    writes the same windows once more.
    """

    def __init__(self, spark: SparkSession, grid: WindowGrid, out: str, state: str, **kernel):
        self.spark, self.grid, self.out, self.state, self.kernel = spark, grid, out, state.rstrip("/"), kernel
        self.load(None)

    def _path(self, name: str):
        path = self.spark._jvm.org.apache.hadoop.fs.Path(f"{self.state}/{name}")
        return path.getFileSystem(self.spark._jsc.hadoopConfiguration()), path

    def _epochs(self) -> list[int]:
        fs, top = self._path("done")
        return sorted(int(f.getPath().getName()) for f in fs.listStatus(top) if f.getPath().getName().isdigit()) if fs.exists(top) else []

    def load(self, before: int | None) -> None:
        """The state after the last finished epoch, or the last one below ``before``."""
        found = [e for e in self._epochs() if before is None or e < before]
        self.epoch = found[-1] if found else -1
        self.live = self.frame = None
        self.next = self.late = 0
        if found:
            facts = self.spark.read.json(f"{self.state}/done/{self.epoch}").first()
            self.next, self.late = facts.next, facts.late
            self.live = self.spark.read.schema("src long, dst long, ts long").parquet(f"{self.state}/live/{self.epoch}")
            if facts.ranked:
                self.frame = self.spark.read.schema("block int, v long, p0 double").parquet(f"{self.state}/frame/{self.epoch}")

    def save(self, epoch: int) -> None:
        self.live.write.mode("overwrite").parquet(f"{self.state}/live/{epoch}")
        if self.frame is not None:
            self.frame.write.mode("overwrite").parquet(f"{self.state}/frame/{epoch}")
        facts = self.spark.createDataFrame([(self.next, self.late, self.frame is not None)], "next int, late long, ranked boolean")
        facts.coalesce(1).write.mode("overwrite").json(f"{self.state}/done/{epoch}")
        for old in [e for e in self._epochs() if e < epoch - 1]:  # a repeated epoch needs the one before
            for kind in ("done", "live", "frame"):
                fs, path = self._path(f"{kind}/{old}")
                fs.delete(path, True)
        self.load(None)

    def __call__(self, batch: DataFrame, epoch: int) -> None:
        """Add a batch; rank every window whose end its time has passed. Events before the live window count as late."""
        if self.epoch >= epoch:
            self.load(epoch)
        batch = pin(batch.select("src", "dst", "ts"))
        high = batch.agg(F.max("ts")).first()[0]
        floor = self.grid.bounds(min(self.next, self.grid.last))[0]
        self.late += batch.where(F.col("ts") < floor).count()
        self.live = (batch if self.live is None else self.live.unionByName(batch)).where(F.col("ts") >= floor)
        while high is not None and self.next <= self.grid.last and self.grid.bounds(self.next)[1] < high:
            self.close()
        self.save(epoch)
        unpin(batch)

    def close(self) -> None:
        w = self.next
        lo, hi = self.grid.bounds(w)
        edges = self.live.where(F.col("ts").between(lo, hi)).select("src", "dst").distinct().selectExpr("0 block", "src", "dst", f"{w} win_lo", f"{w} win_hi")
        self.frame, its = rank_lanes(edges, [(0, [w])], start=self.frame, **self.kernel)
        write_ranks(unpack_lanes(self.frame, [(0, [w])], its), self.out)
        self.next += 1

    def finish(self) -> None:
        while self.next <= self.grid.last and self.live is not None:
            self.close()


def live_rank(stream: DataFrame, grid: WindowGrid, out: str, checkpoint: str, finish: bool = True, **kernel) -> LiveRanker:
    """Drive a stream of (src, dst, ts) to its present end and write every closed window's ranks to ``out``; ``finish`` also
    ranks the windows that are still open. Called again with the same checkpoint, it goes on."""
    ranker = LiveRanker(stream.sparkSession, grid, out, f"{checkpoint}/ranker", **kernel)
    stream.writeStream.foreachBatch(ranker).option("checkpointLocation", checkpoint).trigger(availableNow=True).start().awaitTermination()
    if finish:
        ranker.finish()
    return ranker


def as_timestamps(events: DataFrame) -> DataFrame:
    """Event time as TIMESTAMP from microseconds: watermarks refuse zone-less timestamps."""
    return events.withColumn("at", F.timestamp_micros("ts"))


def live_counts(stream: DataFrame, delta_us: int, slide_us: int, lateness: str = "0 seconds") -> DataFrame:
    """Events per sliding window, closed at both ends (one microsecond longer), with a watermark; ``stream`` has ``at``."""
    w = F.window("at", f"{delta_us + 1} microseconds", f"{slide_us} microseconds")
    return stream.withWatermark("at", lateness).groupBy(w).agg(F.count("*").alias("n")).select(F.unix_micros("window.start").alias("t_lo"), "n")


def live_sessions(stream: DataFrame, gap_us: int, lateness: str = "0 seconds") -> DataFrame:
    """Per pair, sessions of events no further than ``gap_us`` apart: the streaming analogue of activity runs."""
    s = F.session_window("at", f"{gap_us + 1} microseconds")
    return stream.withWatermark("at", lateness).groupBy("src", "dst", s).agg(F.count("*").alias("n")).select("src", "dst", F.unix_micros("session_window.start").alias("t_lo"), "n")


def deduplicated(stream: DataFrame, lateness: str = "1 day") -> DataFrame:
    return stream.withWatermark("at", lateness).dropDuplicatesWithinWatermark(["src", "dst", "ts"])


def replay(spark: SparkSession, path: str, files_per_batch: int = 1) -> DataFrame:
    """A stream over a folder of event files."""
    return spark.readStream.schema("src long, dst long, ts long").option("maxFilesPerTrigger", files_per_batch).parquet(path)


def enriched(stream: DataFrame, facts: DataFrame, key: str) -> DataFrame:
    """Stream-static join: events with the columns of a table that is read anew in every micro-batch."""
    return stream.join(facts, key, "left")


def shipped(orders: DataFrame, lines: DataFrame, within_us: int, lateness: str = "0 seconds") -> DataFrame:
    """Stream-stream join of (key, v, at) with (key, u, at2) into trade events (src, dst, ts): a line belongs to its order
    if it follows within ``within_us``; watermarks bound the state of both sides."""
    o, x = orders.withWatermark("at", lateness).alias("o"), lines.withWatermark("at2", lateness).alias("x")
    on = F.expr(f"o.key = x.key and x.at2 >= o.at and x.at2 <= o.at + make_dt_interval(0, 0, 0, {within_us / 1e6})")
    return o.join(x, on).select(F.col("o.v").alias("src"), F.col("x.u").alias("dst"), F.unix_micros("x.at2").alias("ts"))


class LivePairs(StatefulProcessor):
    """Per pair: the last event, kept until its time plus ``delta_us`` has passed; emits ``in`` when the pair becomes alive
    and ``out`` when an event-time timer expires it."""

    def __init__(self, delta_us: int):
        self.delta = delta_us

    def init(self, handle) -> None:
        self.handle = handle
        self.last = handle.getValueState("last", "ts long")

    def handleInputRows(self, key, rows, timers):  # noqa: N802
        import pandas as pd

        ts = max(int(x) for pdf in rows for x in pdf.ts)
        was = self.last.get()[0] if self.last.exists() else None
        if was is None or ts > was:
            if was is not None:
                self.handle.deleteTimer((was + self.delta) // 1000 + 1)
            self.last.update((ts,))
            self.handle.registerTimer((ts + self.delta) // 1000 + 1)  # milliseconds, after the closed end
        if was is None:
            yield pd.DataFrame({"src": [key[0]], "dst": [key[1]], "ts": [ts], "change": ["in"]})

    def handleExpiredTimer(self, key, timers, expired):  # noqa: N802
        import pandas as pd

        ts = self.last.get()[0]
        self.last.clear()
        yield pd.DataFrame({"src": [key[0]], "dst": [key[1]], "ts": [ts], "change": ["out"]})

    def close(self) -> None:
        pass


def live_pairs(stream: DataFrame, delta_us: int, lateness: str = "0 seconds") -> DataFrame:
    """(src, dst, ts, change): the live graph's edges as they come and go, by transformWithState on event time; needs the
    session's RocksDB state store."""
    keyed = stream.withWatermark("at", lateness).groupBy("src", "dst")
    return keyed.transformWithStateInPandas(LivePairs(delta_us), "src long, dst long, ts long, change string", outputMode="Append", timeMode="EventTime")
