"""Streams of keyword points: windowed counts, sessions, index appends and the best group of each cell so far.

Every operator has a batch twin among the registered queries, and the tests compare the two.
"""

from __future__ import annotations

from collections.abc import Iterator

import pandas as pd
from pyspark.sql import DataFrame, SparkSession
from pyspark.sql import functions as F

from closegroups.operators.lattice import solve
from closegroups.plans.index import Index, append, build_index, open_index

EVENTS = "event_id long, ts timestamp_ntz, user_id long, event_type string, value double, props string"


def event_stream(spark: SparkSession, path: str, files_a_trigger: int = 1) -> DataFrame:
    """Events from a growing folder of Parquet files."""
    own = spark.readStream.schema(EVENTS).option("maxFilesPerTrigger", files_a_trigger).parquet(path)
    return own.withColumn("at", F.col("ts").cast("timestamp"))


def tumbling(events: DataFrame, late: str = "1 day", width: str = "1 day") -> DataFrame:
    """Events of each type in windows; rows older than the watermark are dropped, and Spark counts them."""
    return events.withWatermark("at", late).groupBy(F.window("at", width), "event_type").agg(F.count(F.lit(1)).alias("n")).select(F.col("window.start").alias("begin"), "event_type", "n")


def sliding(events: DataFrame, late: str = "1 day", width: str = "1 day", step: str = "12 hours") -> DataFrame:
    return events.withWatermark("at", late).groupBy(F.window("at", width, step)).agg(F.count(F.lit(1)).alias("n")).select(F.col("window.start").alias("begin"), "n")


def sessions(events: DataFrame, late: str = "1 day", gap: str = "12 hours") -> DataFrame:
    return events.withWatermark("at", late).groupBy(F.session_window("at", gap), "user_id").agg(F.count(F.lit(1)).alias("n")).select(F.col("session_window.start").alias("begin"), "user_id", "n")


def once(events: DataFrame, late: str = "1 day") -> DataFrame:
    """Each event once, if its copies come within the watermark."""
    return events.withWatermark("at", late).dropDuplicatesWithinWatermark(["event_id"])


def points_of(events: DataFrame) -> DataFrame:
    """The postings view of a stream of events."""
    minute = F.expr("cast(timestampdiff(MINUTE, TIMESTAMP_NTZ'2024-01-01 00:00:00', ts) AS bigint)")
    return events.select(F.col("event_id").alias("obj_id"), minute.alias("c0"), F.round(F.col("value") * 100).cast("long").alias("c1"), F.get_json_object("props", "$.k").cast("int").alias("term"))


def versions(spark: SparkSession, folder: str) -> list[int]:
    """Numbers of the whole index versions below folder, oldest first; a version without its manifest was cut short and does not count."""
    jvm = spark._jvm.org.apache.hadoop.fs
    root = jvm.Path(folder)
    fs = root.getFileSystem(spark._jsc.hadoopConfiguration())
    if not fs.exists(root):
        return []
    names = [s.getPath().getName() for s in fs.listStatus(root)]
    return sorted(int(n.removeprefix("batch-")) for n in names if n.startswith("batch-") and fs.exists(jvm.Path(f"{folder}/{n}/manifest/_SUCCESS")))


def latest(spark: SparkSession, folder: str) -> Index | None:
    """The newest whole version of an index that keep_indexed maintains."""
    found = versions(spark, folder)
    return open_index(spark, f"{folder}/batch-{found[-1]}") if found else None


def keep_indexed(points: DataFrame, folder: str, checkpoint: str, fanout: int = 30, leaf_capacity: int = 4096):
    """Appends each micro-batch to the index below folder, as a version named by the batch's number.

    A batch that is replayed after a failure or restart finds its version, or newer ones, and is left out; the last two versions are kept.
    """

    def step(batch: DataFrame, number: int) -> None:
        spark = batch.sparkSession
        done = versions(spark, folder)
        if (done and done[-1] >= number) or not batch.limit(1).count():
            return
        path = f"{folder}/batch-{number}"
        jvm = spark._jvm.org.apache.hadoop.fs
        fs = jvm.Path(folder).getFileSystem(spark._jsc.hadoopConfiguration())
        fs.delete(jvm.Path(path), True)  # what an attempt that was cut short left
        own = batch.dropna()
        if done:
            append(open_index(spark, f"{folder}/batch-{done[-1]}"), own, path)
        else:
            build_index(own, fanout, leaf_capacity, path=path)
        for old in done[:-1]:
            fs.delete(jvm.Path(f"{folder}/batch-{old}"), True)

    return points.writeStream.foreachBatch(step).option("checkpointLocation", checkpoint).trigger(availableNow=True).start()


def best_groups(points: DataFrame, side: int, terms: tuple) -> DataFrame:
    """(node, d): whenever a cell's smallest group of the keywords improves; state is one place list a keyword and cell."""
    from pyspark.sql.streaming import StatefulProcessor, StatefulProcessorHandle

    bit = {t: i for i, t in enumerate(terms)}

    class Best(StatefulProcessor):
        def init(self, handle: StatefulProcessorHandle) -> None:
            self.places = handle.getMapState("places", "bit int, c0 long, c1 long", "obj_id long")
            self.least = handle.getValueState("least", "d long")

        def handleInputRows(self, key, rows: Iterator[pd.DataFrame], timers) -> Iterator[pd.DataFrame]:
            for pdf in rows:
                for t, o, x, y in zip(pdf["term"], pdf["obj_id"], pdf["c0"], pdf["c1"], strict=True):
                    at = (bit[int(t)], int(x), int(y))
                    if not self.places.containsKey(at) or self.places.getValue(at)[0] > int(o):
                        self.places.updateValue(at, (int(o),))
            tuples = [(k[0], 0, v[0], (k[1], k[2])) for k, v in self.places.iterator()]
            now = self.least.get()[0] if self.least.exists() else 1 << 62
            got = solve(tuples, len(terms), now, "l2", 1)
            if got and got[0] < now:
                self.least.update((int(got[0]),))
                yield pd.DataFrame({"node": [key[0]], "d": [int(got[0])]})

        def close(self) -> None:
            pass

    node = (F.floor(F.col("c0") / side) * 65536 + F.floor(F.col("c1") / side)).cast("long")
    own = points.where(F.col("term").isin(*terms)).withColumn("node", node)
    return own.groupBy("node").transformWithStateInPandas(Best(), "node long, d long", "Update", "None")


def run_to_end(frame: DataFrame, name: str, mode: str = "complete", checkpoint: str | None = None) -> DataFrame:
    """Drains a finite stream into a table in memory; for tests and small results."""
    writer = frame.writeStream.format("memory").queryName(name).outputMode(mode).trigger(availableNow=True)
    query = (writer.option("checkpointLocation", checkpoint) if checkpoint else writer).start()
    query.awaitTermination()
    return frame.sparkSession.table(name)
