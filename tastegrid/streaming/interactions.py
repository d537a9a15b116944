"""Streams of interactions."""

from __future__ import annotations

from collections.abc import Iterator

import pandas as pd
from pyspark.sql import DataFrame, SparkSession
from pyspark.sql import functions as F
from pyspark.sql.streaming import StatefulProcessor, StatefulProcessorHandle

from ..plans.staging import scratch  # noqa: F401  a folder for checkpoints and steps

EVENT_SCHEMA = "event_id bigint, ts timestamp_ntz, user_id bigint, event_type string, value double, props string"


def read_event_stream(spark: SparkSession, folder: str, schema: str = EVENT_SCHEMA, files_per_trigger: int = 100, pattern: str | None = None) -> DataFrame:
    """Event files of a folder as a stream, with ts as a timestamp that watermarks take."""
    reader = spark.readStream.schema(schema).option("maxFilesPerTrigger", files_per_trigger)
    reader = reader.option("pathGlobFilter", pattern) if pattern else reader
    return reader.parquet(folder).withColumn("ts", F.col("ts").cast("timestamp"))


def stream_interactions(events: DataFrame, width: str, watermark: str, slide: str | None = None, session: bool = False, item: str = "event_type") -> DataFrame:
    """(window_start, user, item, value): counts in tumbling, sliding or session windows; later data are dropped."""
    w = F.session_window("ts", width) if session else F.window("ts", width, slide) if slide else F.window("ts", width)
    counted = events.withWatermark("ts", watermark).groupBy(w.alias("w"), F.col("user_id").alias("user"), F.col(item).alias("item")).agg(F.count("*").cast("double").alias("value"))
    return counted.select(F.col("w.start").alias("window_start"), "user", "item", "value")


def distinct_events(events: DataFrame, watermark: str, keys: list[str]) -> DataFrame:
    """The first of repeated events within the watermark."""
    return events.withWatermark("ts", watermark).dropDuplicatesWithinWatermark(keys)


class IncrementalCooccurrence:
    """Co-occurrence counts kept up to date by batches of new (user, item) rows.

    A batch adds pairs of new with known items of its users, and pairs among new ones; known pairs are never counted anew. What a
    batch adds is a step of the folder, `v%08d` with the new rows and the new counts, and an empty file `done/v%08d` made last names
    the step, so a lost batch is done again whole. Known rows and counts are those of all named steps, and an object made over the
    same folder goes on from there. Rows already known are ignored, so a batch may be delivered twice. `compact` puts steps together;
    it happens by itself every `merge_every` steps, so that a batch costs about its own size."""

    ROWS, COUNTS = "user bigint, item bigint", "item_i bigint, item_j bigint, cooc bigint"

    def __init__(self, spark: SparkSession, folder: str, merge_every: int = 20) -> None:
        self.spark, self.folder, self.merge_every = spark, folder.rstrip("/"), merge_every
        self._path = spark.sparkContext._jvm.org.apache.hadoop.fs.Path
        self._fs = self._path(self.folder).getFileSystem(spark.sparkContext._jsc.hadoopConfiguration())

    def steps(self) -> list[str]:
        """Named steps that make up the present state: the last that was put together, and those after it."""
        done = self._path(f"{self.folder}/done")
        names = sorted(x.getPath().getName() for x in self._fs.listStatus(done)) if self._fs.exists(done) else []
        whole = [k for k, n in enumerate(names) if n.endswith("-whole")]
        return names[whole[-1] :] if whole else names

    @property
    def version(self) -> int:
        names = self.steps()
        return int(names[-1][1:9]) if names else 0

    def _read(self, table: str, schema: str) -> DataFrame:
        paths = [f"{self.folder}/{n}/{table}" for n in self.steps()]
        return self.spark.read.schema(schema).parquet(*paths) if paths else self.spark.createDataFrame([], schema)

    @property
    def histories(self) -> DataFrame:
        return self._read("histories", self.ROWS)

    @property
    def pairs(self) -> DataFrame:
        return self._read("pairs", self.COUNTS).groupBy("item_i", "item_j").agg(F.sum("cooc").alias("cooc"))

    def _name(self, step: str) -> None:
        self._fs.mkdirs(self._path(f"{self.folder}/done"))
        self._fs.create(self._path(f"{self.folder}/done/{step}"), True).close()

    def process(self, batch: DataFrame, batch_id: int = 0) -> None:
        known, step = self.histories, f"v{self.version + 1:08d}"
        new = batch.select(F.col("user").cast("bigint").alias("user"), F.col("item").cast("bigint").alias("item")).distinct()
        at = f"{self.folder}/{step}"
        new.join(known, ["user", "item"], "left_anti").write.mode("overwrite").parquet(f"{at}/histories")
        new = self.spark.read.schema(self.ROWS).parquet(f"{at}/histories")
        a = new.select(F.col("user").alias("u"), F.col("item").alias("a"))
        inside = a.join(new.select("user", F.col("item").alias("b")), (F.col("u") == F.col("user")) & (F.col("a") < F.col("b"))).select("a", "b")
        across = a.join(known.select("user", F.col("item").alias("b")), F.col("u") == F.col("user")).select("a", "b")
        fresh = inside.unionByName(across).groupBy(F.least("a", "b").alias("item_i"), F.greatest("a", "b").alias("item_j")).agg(F.count("*").alias("cooc"))
        fresh.write.mode("overwrite").parquet(f"{at}/pairs")
        self._name(step)
        if len(self.steps()) >= self.merge_every:
            self.compact()

    def compact(self) -> None:
        """Puts all steps together as one, which the state then begins with."""
        step = f"v{self.version + 1:08d}-whole"
        self.histories.write.mode("overwrite").parquet(f"{self.folder}/{step}/histories")
        self.pairs.write.mode("overwrite").parquet(f"{self.folder}/{step}/pairs")
        self._name(step)

    def run(self, stream: DataFrame, checkpoint: str) -> None:
        """Works through all that a stream of (user, item) rows holds now."""
        stream.writeStream.foreachBatch(self.process).option("checkpointLocation", checkpoint).trigger(availableNow=True).start().awaitTermination()


class _Reservoir(StatefulProcessor):
    """The p items of a user with the smallest draw; the same sample as the batch cut, in whatever order rows come."""

    def __init__(self, p: int, seed: int) -> None:
        self.p, self.seed = p, seed

    def init(self, handle: StatefulProcessorHandle) -> None:
        self.kept = handle.getMapState("kept", "draw string", "item bigint, value double")

    def handleInputRows(self, key, rows, timerValues) -> Iterator[pd.DataFrame]:
        import hashlib

        for pdf in rows:
            for item, value in zip(pdf["item"], pdf["value"]):
                draw = hashlib.md5(f"{self.seed}|{key[0]}|{item}".encode()).hexdigest() + f"|{item}"
                self.kept.updateValue((draw,), (int(item), float(value)))
        found = sorted((k[0], *v) for k, v in self.kept.iterator())
        for draw, _, _ in found[self.p :]:
            self.kept.removeKey((draw,))
        best = found[: self.p]
        yield pd.DataFrame({"user": [key[0]] * len(best), "item": [x[1] for x in best], "value": [x[2] for x in best]})

    def close(self) -> None:
        pass


def streaming_cut(stream: DataFrame, p: int, seed: int = 42) -> DataFrame:
    """A stream (user, item, value) in, and for each touched user the p rows kept so far out (update mode). Needs the RocksDB
    state store, which the session sets: spark.sql.streaming.stateStore.providerClass."""
    return stream.groupBy("user").transformWithStateInPandas(statefulProcessor=_Reservoir(p, seed), outputStructType="user bigint, item bigint, value double", outputMode="Update", timeMode="None")


def recommend_stream(stream: DataFrame, neighbors: DataFrame, checkpoint: str, sink, n: int = 10) -> None:
    """Lists for the users of each arriving batch of (user, item, value), from stored neighbours; sink(lists, batch_id) takes
    them. Works through all that the stream holds now."""
    from ..operators.recommend import recommend

    def one(batch: DataFrame, batch_id: int) -> None:
        sink(recommend(batch, neighbors, n), batch_id)

    stream.writeStream.foreachBatch(one).option("checkpointLocation", checkpoint).trigger(availableNow=True).start().awaitTermination()


def late_rows(query) -> int:
    """Rows that a finished query dropped as too late."""
    return sum(int(op.numRowsDroppedByWatermark) for p in query.recentProgress for op in p.stateOperators)
