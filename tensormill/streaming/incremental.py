"""New observations from a stream: they are appended to the cells, unknown keys get new indices, training goes on from the model.

Cells and dictionaries lie in a folder of shared storage, a directory for each batch. A batch writes its own directories and the cells last,
so that a replay, also after a restart, finds them and changes nothing. The copies for the anchors are placed anew from all cells in each training.
"""

from __future__ import annotations

import time

import numpy as np
from pyspark.sql import DataFrame, SparkSession
from pyspark.sql import functions as F

from tensormill.operators.build import Tensor, dense_index
from tensormill.operators.fit import FitConfig, Trace, fit


class IncrementalTrainer:
    """Indices are append-only, so the factors of old rows stay valid. ``key_types`` are the types of the modes' keys."""

    def __init__(self, spark: SparkSession, key_types: list[str], cfg: FitConfig, store: str):
        self.spark, self.cfg, self.store, self.key_types = spark, cfg, store.rstrip("/"), key_types
        self.model, self.traces = None, []

    def stored(self, name: str, schema: str) -> DataFrame:
        """Rows of all batches, none if there are none yet."""
        path = f"{self.store}/{name}"
        if not self.exists(path):
            return self.spark.createDataFrame([], f"{schema}, batch long")
        return self.spark.read.schema(f"{schema}, batch long").parquet(path)

    def exists(self, path: str) -> bool:
        place = self.spark._jvm.org.apache.hadoop.fs.Path(path)
        return place.getFileSystem(self.spark._jsc.hadoopConfiguration()).exists(place)

    @property
    def cells(self) -> DataFrame:
        return self.stored("cells", ", ".join([*(f"i{m} int" for m in range(len(self.key_types))), "y double"]))

    def dictionary(self, mode: int) -> DataFrame:
        return self.stored(f"dictionary{mode}", f"idx long, key {self.key_types[mode]}")

    def absorb(self, rows: DataFrame, batch: int) -> bool:
        """``rows`` has key0.. and y. A batch that was absorbed before is left out; tells whether it was absorbed now."""
        if self.exists(f"{self.store}/cells/batch={batch}/_SUCCESS"):
            return False
        cells = rows
        for m in range(len(self.key_types)):
            # what an interrupted attempt at this batch wrote does not count
            old = self.dictionary(m).filter(F.col("batch") != batch)
            known = old.agg(F.max("idx")).first()[0]
            new = rows.select(F.col(f"key{m}").alias("key")).distinct().join(old, "key", "left_anti")
            numbered = dense_index(new, ["key"], "idx", new.count()).select((F.col("idx") + (-1 if known is None else known) + 1).alias("idx"), "key")
            numbered.write.mode("overwrite").parquet(f"{self.store}/dictionary{m}/batch={batch}")
            cells = cells.join(self.dictionary(m).select(F.col("idx").cast("int").alias(f"i{m}"), F.col("key").alias(f"key{m}")), f"key{m}")
        cells.select(*(f"i{m}" for m in range(len(self.key_types))), "y").write.mode("overwrite").parquet(f"{self.store}/cells/batch={batch}")
        return True

    def train(self) -> Trace:
        tensor = Tensor(self.cells.drop("batch"), [self.dictionary(m).drop("batch") for m in range(len(self.key_types))])
        self.model = fit(self.spark, tensor, self.cfg, self.model)
        self.traces.append(self.model.trace)
        return self.model.trace


def attach(stream: DataFrame, trainer: IncrementalTrainer, checkpoint: str, train_each: bool = True):
    """Starts a query that absorbs each micro-batch; returns it."""

    def step(rows: DataFrame, batch: int) -> None:
        if trainer.absorb(rows, batch) and train_each:
            trainer.train()

    return stream.writeStream.foreachBatch(step).option("checkpointLocation", checkpoint).trigger(availableNow=True).start()


def event_stream(spark: SparkSession, folder: str, delay: str = "3 hours") -> DataFrame:
    """The events of a folder of Parquet files as a stream with a watermark; rows later than ``delay`` are dropped."""
    schema = spark.read.parquet(folder).schema
    stream = spark.readStream.schema(schema).option("maxFilesPerTrigger", 1).parquet(folder)
    return stream.withColumn("ts", F.col("ts").cast("timestamp")).withWatermark("ts", delay)


def drain(spark: SparkSession, stream: DataFrame, checkpoint: str, mode: str = "complete") -> DataFrame:
    """Runs a stream to its end and returns its rows: appended ones lie in files beside the checkpoint, others in the memory sink."""
    import uuid

    if mode == "append":
        path = f"{checkpoint}-rows"
        query = stream.writeStream.format("parquet").option("path", path).outputMode(mode).option("checkpointLocation", checkpoint).trigger(availableNow=True).start()
        query.awaitTermination()
        return spark.read.schema(stream.schema).parquet(path)
    name = "drained_" + uuid.uuid4().hex
    query = stream.writeStream.format("memory").queryName(name).outputMode(mode).option("checkpointLocation", checkpoint).trigger(availableNow=True).start()
    query.awaitTermination()
    return spark.table(name)


def write_closing_row(events: DataFrame, folder: str, delay: str) -> None:
    """Adds a row without values, so late that the watermark passes every window of the events before it; its own window never closes."""
    time.sleep(1.1)  # files are read in the order of their times, which some stores keep in seconds
    late = events.agg((F.max("ts") + F.expr(f"interval {delay}") + F.expr("interval 2 days")).alias("ts"))
    late.select(*(F.col("ts").cast(kind) if c == "ts" else F.lit(None).cast(kind).alias(c) for c, kind in events.dtypes)).coalesce(1).write.mode("append").parquet(folder)


def degrees(stream: DataFrame) -> DataFrame:
    return stream.groupBy("user_id", F.window("ts", "1 day").alias("w")).agg(F.count(F.lit(1)).alias("events"), F.sum("value").alias("total")).select("user_id", F.col("w.start").alias("day"), "events", "total")


def sessions(stream: DataFrame, gap: str = "6 hours") -> DataFrame:
    return stream.groupBy("user_id", F.session_window("ts", gap).alias("w")).agg(F.count(F.lit(1)).alias("events")).select("user_id", F.col("w.start").alias("began"), "events")


def without_repeats(stream: DataFrame) -> DataFrame:
    return stream.dropDuplicatesWithinWatermark(["event_id"])


def running_moments(old: tuple[int, float, float], values: np.ndarray) -> tuple[int, float, float]:
    """Count, mean and sum of squares of a key's residuals after new ones."""
    n, mean, squares = old
    for x in values:
        n += 1
        d = x - mean
        mean += d / n
        squares += d * (x - mean)
    return n, mean, squares


def moments(stream: DataFrame, key: str = "user_id", value: str = "value") -> DataFrame:
    """(key, n, mean, squares) after each micro-batch of those keys that it touched: state of three numbers a key, updated in batches."""
    import pandas as pd
    from pyspark.sql.streaming.state import GroupState, GroupStateTimeout

    def update(keys: tuple, frames, state: GroupState):
        old = state.get if state.exists else (0, 0.0, 0.0)
        for frame in frames:
            old = running_moments(tuple(old), frame[value].to_numpy(float))
        state.update(tuple(old))
        yield pd.DataFrame([(keys[0], *old)], columns=[key, "n", "mean", "squares"])

    kind = stream.schema[key].dataType.simpleString()
    fields = "n long, mean double, squares double"
    return stream.select(key, value).filter(F.col(value).isNotNull()).groupBy(key).applyInPandasWithState(update, f"{key} {kind}, {fields}", fields, "update", GroupStateTimeout.NoTimeout)


def with_late_rows(stream: DataFrame, on_time: str, late: str, checkpoint: str, delay: str = "3 hours", time: str = "ts"):
    """Starts a query that appends rows to the folder ``on_time``, and those later than ``delay`` behind the newest time of earlier batches to ``late``.

    The newest time lies beside them, a row for each batch; a batch that runs again writes the same rows to its own directories.
    """

    def step(rows: DataFrame, batch: int) -> None:
        spark = rows.sparkSession
        rows = rows.persist()
        marks = spark.createDataFrame([], "top timestamp, batch long")
        path = spark._jvm.org.apache.hadoop.fs.Path(f"{on_time}.marks")
        if path.getFileSystem(spark._jsc.hadoopConfiguration()).exists(path):
            marks = spark.read.schema("top timestamp, batch long").parquet(f"{on_time}.marks").filter(F.col("batch") < batch)
        newest = marks.agg(F.max("top").alias("top"))
        marked = rows.join(F.broadcast(newest)).withColumn("__late", F.coalesce(F.col(time) < F.col("top") - F.expr(f"interval {delay}"), F.lit(False))).drop("top")
        for folder, is_late in ((late, True), (on_time, False)):
            marked.filter(F.col("__late") == is_late).drop("__late").write.mode("overwrite").parquet(f"{folder}/batch={batch}")
        rows.agg(F.max(time).cast("timestamp").alias("top")).write.mode("overwrite").parquet(f"{on_time}.marks/batch={batch}")
        rows.unpersist()

    return stream.writeStream.foreachBatch(step).option("checkpointLocation", checkpoint).trigger(availableNow=True).start()
