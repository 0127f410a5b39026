"""Searches and edges kept up to date by streams."""

from __future__ import annotations

import pandas as pd
from pyspark.errors import AnalysisException
from pyspark.sql import Column, DataFrame, SparkSession
from pyspark.sql import functions as F
from pyspark.sql.streaming import StatefulProcessor, StatefulProcessorHandle, StreamingQuery

from frontier.operators.search import Options, search
from frontier.plans.session import ensure_checkpoints
from frontier.schema import as_edges
from frontier.streaming.windows import LATENESS


def event_stream(spark: SparkSession, path: str, schema, files_per_batch: int = 1) -> DataFrame:
    return spark.readStream.schema(schema).option("maxFilesPerTrigger", files_per_batch).parquet(path)


def late_dropped(stream: DataFrame, lateness: str = LATENESS) -> DataFrame:
    """The stream with a watermark on its time column ``at``."""
    return stream.withWatermark("at", lateness)


def new_edges(stream: DataFrame, lateness: str = LATENESS) -> DataFrame:
    """User-to-key edges of timed events, each once within the watermark."""
    edges = stream.where("k is not null").select(F.col("user_id").alias("src"), F.col("k").alias("dst"), "at")
    return edges.withWatermark("at", lateness).dropDuplicatesWithinWatermark(["src", "dst"])


class GrowingSearch:
    """A search over edges that only ever get more.

    Levels can only fall, so a batch's new edges whose target improves are the
    seeds of a relaxation that reads only the blocks of edges and levels that it
    reaches. Both live as tables under ``path``, a folder for each batch, parted by
    vertex modulo ``blocks``: all edges of the batch, and the levels that it changed.
    What is known of a vertex is the least of its stored levels. Which batches are done
    is read from storage, so a search goes on after a restart; a batch that is replayed
    is written over, and whatever came from it or later batches doesn't count. Edges
    with a null end are left out; empty batches change nothing.
    """

    def __init__(self, spark: SparkSession, path: str, root: int, blocks: int = 64):
        self.spark, self.path, self.root, self.blocks = spark, path.rstrip("/"), root, blocks
        ensure_checkpoints(spark)

    def _block(self, column: str) -> Column:
        return F.pmod(F.col(column), F.lit(self.blocks)).cast("int")

    def _stored(self, kind: str, columns: str, before: int | None) -> DataFrame:
        """A table's rows of the batches before the given one."""
        schema = f"{columns}, batch long, block int"
        try:
            rows = self.spark.read.schema(schema).parquet(f"{self.path}/{kind}")
            rows.schema  # noqa: B018
        except AnalysisException as missing:
            if missing.getCondition() != "PATH_NOT_FOUND":
                raise
            rows = self.spark.createDataFrame([], schema)
        return rows if before is None else rows.where(F.col("batch") < before)

    def _write(self, rows: DataFrame, vertex: str, kind: str, number: int) -> None:
        rows.withColumn("block", self._block(vertex)).write.mode("overwrite").partitionBy("block").parquet(f"{self.path}/{kind}/batch={number}")

    def edges(self, before: int | None = None) -> DataFrame:
        return self._stored("edges", "src long, dst long", before).select("src", "dst", "block")

    def _levels(self, before: int | None, blocks: list[int] | None = None) -> DataFrame:
        rows = self._stored("levels", "v long, level int", before)
        rows = rows if blocks is None else rows.where(F.col("block").isin(blocks))
        rows = rows.select("v", "level")
        if blocks is None or self.root % self.blocks in blocks:
            rows = rows.union(self.spark.createDataFrame([(self.root, 0)], "v long, level int"))
        return rows.groupBy("v").agg(F.min("level").alias("level"))

    def levels(self) -> DataFrame:
        """(v, level) after the last batch."""
        return self._levels(None)

    def _touched(self, rows: DataFrame, column: str) -> list[int]:
        return sorted(r[0] for r in rows.select(self._block(column)).distinct().collect())

    def take(self, batch: DataFrame, number: int) -> None:
        """Fold one micro-batch in; usable as a foreachBatch function."""
        self._write(batch.select(F.col("src").cast("long"), F.col("dst").cast("long")).where("src is not null and dst is not null").distinct(), "src", "edges", number)
        new = self._stored("edges", "src long, dst long", number + 1).where(F.col("batch") == number).select("src", "dst").checkpoint()
        changed = self.spark.createDataFrame([], "v long, level int")
        sources = self._levels(number, self._touched(new, "src"))
        steps = new
        while True:
            offers = steps.join(sources, F.col("src") == F.col("v")).groupBy("dst").agg((F.min("level") + 1).cast("int").alias("offer")).checkpoint()
            near = self._levels(number, self._touched(offers, "dst")).union(changed).groupBy("v").agg(F.min("level").alias("known"))
            better = offers.join(near, F.col("dst") == F.col("v"), "left").where("known is null or offer < known")
            better = better.select(F.col("dst").alias("v"), F.col("offer").alias("level")).checkpoint()
            if better.isEmpty():
                break
            changed = changed.union(better).groupBy("v").agg(F.min("level").alias("level")).checkpoint()
            sources = better
            steps = self.edges(number + 1).where(F.col("block").isin(self._touched(better, "v"))).select("src", "dst")
        self._write(changed, "v", "levels", number)

    def start(self, stream: DataFrame, checkpoint: str) -> StreamingQuery:
        return stream.writeStream.foreachBatch(self.take).option("checkpointLocation", checkpoint).trigger(availableNow=True).start()

    def again(self) -> DataFrame:
        """The same levels from scratch, for checking."""
        return search(as_edges(self.edges()), self.root, Options(method="bitmap")).tree.select("v", "level")


class NextEvent(StatefulProcessor):
    """Keeps each user's last event and emits the edge to the next one. Events
    must reach it in the order of their times, as they do from ordered batches;
    inside a batch they are sorted here, all frames of a user together."""

    def init(self, handle: StatefulProcessorHandle) -> None:
        self.last = handle.getValueState("last", "event_id long")

    def handleInputRows(self, key, rows, timers):
        frames = [frame[["at", "event_id"]] for frame in rows if len(frame)]
        if not frames:
            return
        ids = pd.concat(frames).sort_values(["at", "event_id"])["event_id"].tolist()
        chain = ([self.last.get()[0]] if self.last.exists() else []) + ids
        self.last.update((chain[-1],))
        yield pd.DataFrame({"src": chain[:-1], "dst": chain[1:]}, dtype="int64")

    def close(self) -> None:
        pass


def event_edges(stream: DataFrame) -> DataFrame:
    """Edges from each event to the same user's next, made as events arrive."""
    keyed = stream.select("user_id", "event_id", "at").groupBy("user_id")
    return keyed.transformWithStateInPandas(NextEvent(), outputStructType="src long, dst long", outputMode="Append", timeMode="None")
