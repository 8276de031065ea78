"""Cells of event windows, and releases window by window.

Windows that a release is made of are tumbling: people who appear in two overlapping releases could be told apart by
comparing them, so sliding and session windows serve counts only."""

from __future__ import annotations

from decimal import Decimal

from pyspark.sql import Column, DataFrame, SparkSession
from pyspark.sql import functions as F

from ..operators.publish import release
from ..plans.workloads import Workload, evt
from ..search.parallel import search
from ..sources.tables import event_stream
from ..spec import Thresholds


def window_cells(events: DataFrame, length: str = "7 days", late: str = "2 days", slide: str | None = None, session: str | None = None, by: Column | None = None) -> DataFrame:
    """window_start and the cells of each window; rows later than `late` are left out by the watermark. Repeated event
    ids within it count once."""
    spec = evt(events.sparkSession, "", events).spec
    rows = events.withWatermark("ts", late) if events.isStreaming else events
    rows = rows.dropDuplicatesWithinWatermark(["event_id"]) if events.isStreaming else rows.dropDuplicates(["event_id"])
    window = F.session_window("ts", session) if session else F.window("ts", length, slide) if slide else F.window("ts", length)
    coded = rows.select("ts", *(a.leaf().alias(n) for a, n in zip(spec.qi, spec.names, strict=True)), spec.sa().alias("sa"), spec.cls().alias("cls")).dropna(subset=[*spec.names, "sa"])
    keys = [*spec.names, "sa", "cls"] if by is None else [by]
    return coded.groupBy(window.alias("w"), *keys).agg(F.count(F.lit(1)).alias("cnt")).select(F.col("w.start").alias("window_start"), *keys, "cnt")


def stream_cells(spark: SparkSession, folder: str, sink: str, checkpoint: str, **options) -> DataFrame:
    """Runs a folder of event files through the stream to its end. Cells of a window are appended to the sink, a Parquet
    folder, once the watermark has closed it; the state holds open windows only."""
    query = window_cells(event_stream(spark, folder), **options).writeStream.outputMode("append").format("parquet").option("path", sink).option("checkpointLocation", checkpoint).trigger(availableNow=True).start()
    try:
        query.awaitTermination()
    finally:
        query.stop()
    return spark.read.parquet(sink)


#: What has become of a window: RELEASED, or BLOCKED where no cut is allowed.
LOG = "window_start timestamp, status string, n_rows long, cost decimal(38,0), cut string, epoch long"


class WindowReleases:
    """Releases of a stream, one for each tumbling window of event time, under folders that all machines share.

    Events count once by their id. They wait in `waiting`, by window, until the watermark (the greatest event time less
    `late`) has passed the window's end; the window is then released under its own best cut into `released`, and a row
    goes to `log`, also where no cut is allowed. A window is released once: events that come later for it are set aside
    in `late`, as a second release of their window could be compared with the first. All writes of a batch replace
    themselves when it is repeated."""

    def __init__(self, spark: SparkSession, folder: str, thresholds: Thresholds, scheme: str, metric: str, length: str = "7 days", late: str = "2 days"):
        self.spark, self.folder, self.thresholds, self.scheme, self.metric = spark, folder, thresholds, scheme, metric
        self.length, self.late = length, late

    def _read(self, name: str, schema) -> DataFrame:
        from pyspark.errors import AnalysisException

        try:
            return self.spark.read.schema(schema).parquet(f"{self.folder}/{name}")
        except AnalysisException:  # nothing is written yet
            return self.spark.createDataFrame([], schema)

    def log(self) -> DataFrame:
        return self._read("log", LOG).select(*(c.split()[0] for c in LOG.split(", ")))

    def batch(self, rows: DataFrame, epoch: int) -> None:
        dealt = rows.withColumn("window_start", F.window("ts", self.length)["start"])
        # a batch that is repeated finds the windows open that it has released itself
        done = F.broadcast(self.log().where(F.col("epoch") < epoch).select("window_start"))
        for name, some in (("waiting", dealt.join(done, "window_start", "left_anti")), ("late", dealt.join(done, "window_start", "left_semi"))):
            some.withColumn("of_window", F.date_format("window_start", "yyyyMMdd'T'HHmmss")).write.mode("overwrite").partitionBy("of_window").parquet(f"{self.folder}/{name}/epoch={epoch}")
        self.release_closed(dealt.schema, epoch)

    def release_closed(self, schema, epoch: int, every: bool = False) -> None:
        """Releases the windows behind the watermark, or every one at the end of a stream."""
        waiting = self._read("waiting", schema)
        # the log has a row for each window ever released: a table of the size of a calendar
        open_ = waiting.join(F.broadcast(self.log().select("window_start")), "window_start", "left_anti")
        mark = waiting.agg((F.max("ts") - F.expr(f"interval {self.late}")).alias("mark")).first()[0]
        closes = F.col("window_start") + F.expr(f"interval {self.length}") <= F.lit(mark)
        ready = open_ if every else open_.where(closes)
        for row in ready.groupBy("window_start").agg(F.date_format("window_start", "yyyyMMdd'T'HHmmss").alias("name")).orderBy("window_start").toLocalIterator():
            # folders of other windows are not read
            self.release_one(waiting.where(F.col("of_window") == row["name"]).select(*schema.names).drop("window_start"), row["window_start"], row["name"], epoch)

    def release_one(self, rows: DataFrame, start, name: str, epoch: int) -> None:
        work: Workload = evt(self.spark, "", rows)
        cells = work.cells().persist()
        n = int(cells.agg(F.sum("cnt")).first()[0] or 0)
        result = search(cells, work.trees, self.thresholds, self.scheme, self.metric)
        if result.cut is not None:
            out = release(rows, work.spec, result.cut, cells, self.thresholds, self.scheme)
            out.write.mode("overwrite").parquet(f"{self.folder}/released/of_window={name}")
        cells.unpersist()
        entry = (start, "BLOCKED" if result.cut is None else "RELEASED", n, None if result.cost is None else Decimal(result.cost), None if result.cut is None else str(result.cut), epoch)
        self.spark.createDataFrame([entry], LOG).coalesce(1).write.mode("overwrite").parquet(f"{self.folder}/log/of_window={name}")

    def run(self, events: DataFrame, close: bool = False) -> DataFrame:
        """Takes what has come; with `close` the stream is over, and open windows are released too. Gives the log."""
        once = events.withWatermark("ts", self.late).dropDuplicatesWithinWatermark(["event_id"])
        query = once.writeStream.foreachBatch(self.batch).option("checkpointLocation", f"{self.folder}/checkpoint").trigger(availableNow=True).start()
        try:
            query.awaitTermination()
        finally:
            query.stop()
        if close:
            self.release_closed(events.withColumn("window_start", F.window("ts", self.length)["start"]).schema, 1 << 62, True)
        return self.log()
