"""The controller over a stream of events: a day is a frame, and closes with the watermark."""

from __future__ import annotations

from pyspark.sql import DataFrame, SparkSession
from pyspark.sql import functions as F
from pyspark.sql import types as T
from pyspark.sql.streaming import StreamingQuery

from ..plans.control import Controller
from ..sources.logs import CONTROL, read_control_log, write_control_log

EVENTS = T.StructType(
    [T.StructField("event_id", T.LongType()), T.StructField("ts", T.TimestampNTZType()), T.StructField("user_id", T.LongType()), T.StructField("event_type", T.StringType()), T.StructField("value", T.DoubleType()), T.StructField("props", T.StringType())]
)
LEVEL = 45.0


def read_events(spark: SparkSession, folder: str, late: str = "1 hour", files: int = 1) -> DataFrame:
    """Events of a folder as a stream; the zone-less time becomes an instant, which watermarks need."""
    raw = spark.readStream.schema(EVENTS).option("maxFilesPerTrigger", files).parquet(folder)
    return raw.withColumn("ts", F.col("ts").cast("timestamp")).withWatermark("ts", late)


def deduplicated(events: DataFrame) -> DataFrame:
    return events.dropDuplicatesWithinWatermark(["event_id"])


def day_loads(events: DataFrame) -> DataFrame:
    """Per closed day: events, those above the level, and the largest value."""
    return events.groupBy(F.window("ts", "1 day").alias("day")).agg(F.count("*").alias("events"), F.count_if(F.col("value") > LEVEL).alias("hot"), F.max("value").alias("top"))


def sliding_loads(events: DataFrame) -> DataFrame:
    return events.groupBy(F.window("ts", "6 hours", "1 hour").alias("span")).agg(F.count("*").alias("events"), F.count_if(F.col("value") > LEVEL).alias("hot"))


def user_bursts(events: DataFrame, gap: str = "2 hours") -> DataFrame:
    return events.groupBy("user_id", F.session_window("ts", gap).alias("burst")).agg(F.count("*").alias("events"), F.max("value").alias("top"))


def with_racks(loads: DataFrame, nation: DataFrame, key: str) -> DataFrame:
    """A stream joined with the static machine table."""
    return loads.join(F.broadcast(nation.select(F.col("n_nationkey").alias("node"), F.col("n_regionkey").alias("rack"))), F.pmod(F.col(key), F.lit(25)) == F.col("node"))


def modelled_seconds(events: int, hot: int, p: float) -> float:
    """Time of a day at percentage p: fixed, a share for all events and a larger one for hot ones."""
    return 1.0 + (0.0002 * events + 0.002 * hot) * (1 - p / 100)


class ControlSink:
    """Folds closed days into a controller; the rows of each trigger are one log, so a restart resumes from those before it.

    ``folder`` may lie in any file system that Spark writes to, and belongs to one checkpoint. A
    replayed trigger writes its own log anew. Logs are read when a run starts, not at each trigger.
    """

    def __init__(self, folder: str, target: float, step: float = 0.0):
        self.folder, self.target, self.step = folder, target, step
        self._control, self._last, self._next = Controller(target, step=step), "", None

    def _logs(self, spark: SparkSession) -> DataFrame:
        write_control_log(spark.createDataFrame([], CONTROL), f"{self.folder}/batch=-1", "json", "ignore")  # the folder is there from now on
        return read_control_log(spark, self.folder, "json", T.StructType([*CONTROL.fields, T.StructField("batch", T.LongType())]))

    def rows(self) -> list[dict]:
        """One row a day, in order."""
        return [r.asDict() for r in self._logs(SparkSession.active()).drop("batch").orderBy("day").collect()]

    def _resume(self, spark: SparkSession, batch_id: int) -> None:
        self._control, self._last = Controller(self.target, step=self.step), ""
        for r in self._logs(spark).filter(F.col("batch") < batch_id).orderBy("day").collect():  # a row a day
            self._control.observe(r["t"])
            self._last = r["day"]

    def __call__(self, batch: DataFrame, batch_id: int) -> None:
        if batch_id != self._next:
            self._resume(batch.sparkSession, batch_id)
        self._next, out = None, []  # a trigger that fails is resumed from the logs
        days = batch.select(F.date_format("day.start", "yyyy-MM-dd").alias("d"), "events", "hot").orderBy("d")
        for r in days.collect():  # closed days of one trigger: a handful
            if r["d"] <= self._last:
                continue
            p = self._control.now
            t = modelled_seconds(r["events"], r["hot"], p)
            after = self._control.observe(t)
            out.append((r["d"], float(p), t, float(self.target), self._control.branch, float(after)))
            self._last = r["d"]
        if out:
            write_control_log(batch.sparkSession.createDataFrame(out, CONTROL).coalesce(1), f"{self.folder}/batch={batch_id}", "json")
        self._next = batch_id + 1


def run_stream(spark: SparkSession, folder: str, sink: ControlSink, checkpoint: str) -> StreamingQuery:
    """Drains what is there; the checkpoint and the sink's rows make it restartable."""
    loads = day_loads(read_events(spark, folder))
    return loads.writeStream.outputMode("append").foreachBatch(sink).option("checkpointLocation", checkpoint).trigger(availableNow=True).start()


def batch_control(loads: list[tuple[str, int, int]], target: float, step: float = 0.0) -> list[dict]:
    """The same fold over (day, events, hot) rows at hand."""
    control, out = Controller(target, step=step), []
    for day, events, hot in loads:
        p = control.now
        t = modelled_seconds(events, hot, p)
        out.append({"day": day, "p": p, "t": t, "target": target, "branch": control.branch, "p_next": control.observe(t)} | {"branch": control.branch})
    return out
