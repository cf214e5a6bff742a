"""Keeping an explanation's raw material up to date while rows arrive."""

from __future__ import annotations

from pyspark.sql import DataFrame, SparkSession
from pyspark.sql import functions as F

from ..operators.skyline import skyline


class Watch:
    """Floors and match skylines of a single-relation stream. Both only grow with additions, so each batch merges its
    own floors and skyline into the state. A verdict on aggregates can flip and must be computed anew."""

    def __init__(self, spark: SparkSession, axes: dict[str, str], kept: str, tuples: dict[int, str]):
        self.spark, self.axes, self.kept, self.tuples = spark, axes, kept, tuples
        self.floors: dict[str, float | None] = dict.fromkeys(axes)
        self.front: list[tuple] = []

    def batch(self, df: DataFrame, epoch: int = 0) -> None:
        df = df.withColumns({n: F.expr(e).cast("double") for n, e in self.axes.items()}).persist()
        row = df.where(self.kept).agg(*(F.max(n).alias(n) for n in self.axes)).first()
        for n in self.axes:
            self.floors[n] = max((x for x in (self.floors[n], row[n]) if x is not None), default=None)
        match = None
        for k, cond in self.tuples.items():
            part = df.where(cond).select(F.lit(k).alias("tuple_id"), *self.axes)
            match = part if match is None else match.unionByName(part)
        held = self.spark.createDataFrame(self.front, match.schema)
        names = list(self.axes)
        front = skyline(match.unionByName(held), names, "tuple_id", "local_global")
        self.front = [tuple(r) for r in front.collect()]  # a skyline: as small as what the explanation works on
        df.unpersist()

    def state(self) -> DataFrame:
        names = ", ".join(f"{n} double" for n in self.axes)
        return self.spark.createDataFrame(sorted(self.front), f"tuple_id int, {names}")


def watch(stream: DataFrame, w: Watch, checkpoint: str):
    """Feed a stream to a Watch, once for all available rows; rows repeated within the watermark count once."""
    clean = stream.withWatermark("ts", "1 hour").dropDuplicatesWithinWatermark(["event_id"])
    return clean.writeStream.foreachBatch(w.batch).option("checkpointLocation", checkpoint).trigger(availableNow=True).start()


def windowed(events: DataFrame, size: str = "1 day", slide: str | None = None, late: str = "1 hour") -> DataFrame:
    """Counts and sums of values per window and type; the same plan for a stream and for a table."""
    w = F.window("ts", size, slide) if slide else F.window("ts", size)
    return events.withWatermark("ts", late).groupBy(w.alias("w"), "event_type").agg(
        F.count("*").alias("n"), F.sum(F.col("value").cast("decimal(18,2)")).alias("total")
    )


def sessions(events: DataFrame, gap: str = "30 minutes") -> DataFrame:
    return events.groupBy(F.session_window("ts", gap).alias("s"), "user_id").agg(F.count("*").alias("n"))


def replay(spark: SparkSession, folder: str, name: str, schema, files_per_batch: int = 1) -> DataFrame:
    """The Parquet files of a folder that have a name (or match it) as a stream."""
    reader = spark.readStream.schema(schema).option("pathGlobFilter", name).option("maxFilesPerTrigger", files_per_batch)
    return reader.parquet(folder)
