"""Streaming forms: windows over events, deduplication, interval joins, and walks that grow with their arcs."""

from __future__ import annotations

from pyspark.sql import DataFrame, SparkSession
from pyspark.sql import functions as F
from pyspark.sql.types import LongType, StructType

from walklog.sources.store import keep


def stream_arcs(spark: SparkSession, path: str, schema: str, per_trigger: int | None = None) -> DataFrame:
    reader = spark.readStream.schema(schema)
    return (reader.option("maxFilesPerTrigger", per_trigger) if per_trigger else reader).parquet(path)


def event_windows(events: DataFrame, kind: str, length: str = "1 day", slide: str | None = None, late: str | None = None) -> DataFrame:
    """Events by type and tumbling, sliding or session window, of a batch or a stream; rows later than `late` are dropped in streams."""
    timed = events.withColumn("ts", F.col("ts").cast("timestamp"))
    timed = timed.withWatermark("ts", late) if late else timed
    w = F.session_window("ts", length) if kind == "session" else F.window("ts", length, slide or length)
    out = timed.groupBy(w.alias("w"), "event_type").agg(F.count(F.lit(1)).alias("n"), F.sum("value").alias("total"))
    return out.select(F.col("w.start").alias("start"), F.col("w.end").alias("end"), "event_type", "n", "total")


def once(events: DataFrame, late: str) -> DataFrame:
    """Each event_id once, as long as repeats come within `late`."""
    return events.withColumn("ts", F.col("ts").cast("timestamp")).withWatermark("ts", late).dropDuplicatesWithinWatermark(["event_id"])


def viewed_then_bought(views: DataFrame, buys: DataFrame, within: str, late: str) -> DataFrame:
    """Stream-stream join: purchases of a user at most `within` after a view."""
    v = views.select(F.col("user_id").alias("v_user"), F.col("ts").cast("timestamp").alias("v_ts"), F.col("event_id").alias("v_id")).withWatermark("v_ts", late)
    b = buys.select(F.col("user_id").alias("b_user"), F.col("ts").cast("timestamp").alias("b_ts"), F.col("event_id").alias("b_id")).withWatermark("b_ts", late)
    return v.join(b, (F.col("v_user") == F.col("b_user")) & (F.col("b_ts") > F.col("v_ts")) & (F.col("b_ts") <= F.col("v_ts") + F.expr(f"interval {within}")))


class IncrementalReach:
    """Terms reached over arcs that arrive in batches; arcs are never withdrawn.

    Use `batch` with foreachBatch. A new arc matters where its source was reached before or is reached now. All state
    lies below `root`, one folder a batch: a batch that is replayed replaces what its broken-off run left, one that was
    finished is not done again, and another process goes on where this one stopped.
    """

    def __init__(self, seeds: DataFrame, root: str):
        self.spark, self.root = seeds.sparkSession, root.rstrip("/")
        self.kind = seeds.schema["term"].dataType
        self._path = self.spark.sparkContext._jvm.org.apache.hadoop.fs.Path
        self._fs = self._path(self.root).getFileSystem(self.spark.sparkContext._jsc.hadoopConfiguration())
        if not self._exists("seen/batch=-1/_SUCCESS"):
            seeds.select("term").distinct().write.mode("overwrite").parquet(f"{self.root}/seen/batch=-1")

    def _exists(self, at: str) -> bool:
        return self._fs.exists(self._path(f"{self.root}/{at}"))

    def _read(self, name: str, schema: StructType, upto: int | None) -> DataFrame:
        rows = self.spark.read.schema(schema.add("batch", LongType())).parquet(f"{self.root}/{name}")
        return (rows if upto is None else rows.where(F.col("batch") <= upto)).drop("batch")

    def batch(self, new: DataFrame, number: int) -> None:
        if self._exists(f"done/{number}"):
            return
        self._fs.delete(self._path(f"{self.root}/seen/batch={number}"), True)
        new.select("src", "dst").where("src is not null and dst is not null").distinct().write.mode("overwrite").parquet(f"{self.root}/arcs/batch={number}")
        arcs = self._read("arcs", StructType().add("src", self.kind).add("dst", self.kind), number)
        fresh = self.spark.read.schema(arcs.schema).parquet(f"{self.root}/arcs/batch={number}")
        go = lambda terms, over: terms.join(over, F.col("term") == F.col("src")).select(F.col("dst").alias("term")).distinct()
        found = go(self.reached(number), fresh)
        while True:
            frontier, n = keep(found.join(self.reached(number), "term", "left_anti"), "frontier")
            if not n:
                break
            frontier.write.mode("append").parquet(f"{self.root}/seen/batch={number}")
            found = go(frontier, arcs)
        self._fs.mkdirs(self._path(f"{self.root}/done/{number}"))

    def reached(self, upto: int | None = None) -> DataFrame:
        return self._read("seen", StructType().add("term", self.kind), upto)


def available_now(df: DataFrame, sink, checkpoint: str, mode: str = "append") -> None:
    """Run a stream over what is there now; sink(batch, number) gets each batch."""
    df.writeStream.foreachBatch(sink).option("checkpointLocation", checkpoint).outputMode(mode).trigger(availableNow=True).start().awaitTermination()


def successors(events: DataFrame) -> DataFrame:
    """src, dst: each event and the next of its user, with the last one kept as state between batches.

    Batches must come in order of time; inside a batch any order will do.
    """
    from collections.abc import Iterator

    import pandas as pd

    def go(key: tuple, parts: Iterator[pd.DataFrame], state) -> Iterator[pd.DataFrame]:
        rows = pd.concat(parts).sort_values(["ts", "event_id"])
        ids = ([state.get[0]] if state.exists else []) + [int(x) for x in rows["event_id"]]
        state.update((ids[-1],))
        yield pd.DataFrame({"src": ids[:-1], "dst": ids[1:]})

    timed = events.select("user_id", "event_id", F.col("ts").cast("timestamp").alias("ts"))
    return timed.groupBy("user_id").applyInPandasWithState(go, "src long, dst long", "last long", "append", "NoTimeout")
