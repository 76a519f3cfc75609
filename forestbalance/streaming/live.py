"""Streams of leaf changes: windows, late data, live tree weights and repartitioning inside foreachBatch."""

from __future__ import annotations

from collections.abc import Iterator

import pandas as pd
from pyspark.sql import DataFrame, SparkSession
from pyspark.sql import functions as F
from pyspark.sql.streaming.stateful_processor import StatefulProcessor, StatefulProcessorHandle

from forestbalance.config import RepartitionConfig
from forestbalance.repartition import core as R
from forestbalance.shared import cut_lineage, shared_dir

EVENTS = "event_id long, ts timestamp_ntz, user_id long, event_type string, value double, props string"


def event_stream(spark: SparkSession, sf_dir: str) -> DataFrame:
    """The events table as a stream, its time as a timestamp."""
    rows = spark.readStream.schema(EVENTS).option("pathGlobFilter", "events.parquet").parquet(sf_dir)
    return rows.withColumn("ts", F.col("ts").cast("timestamp"))


def drain(stream: DataFrame, name: str, mode: str = "append") -> DataFrame:
    """Run a stream over what there is and return its result, written to the shared folder batch by batch."""
    import uuid

    spark, base = stream.sparkSession, f"{shared_dir(stream.sparkSession)}/{name}-{uuid.uuid4().hex}"
    spark.createDataFrame([], stream.schema).write.parquet(f"{base}/out")

    def keep(batch: DataFrame, number: int) -> None:
        # A batch that is run again writes the same folder: the result does not change.
        batch.write.mode("overwrite").parquet(f"{base}/batch={number}" if mode != "complete" else f"{base}/last")

    stream.writeStream.outputMode(mode).option("checkpointLocation", f"{base}/state").foreachBatch(keep).trigger(availableNow=True).start().awaitTermination()
    spot = f"{base}/batch=*" if mode != "complete" else f"{base}/last"
    try:
        return spark.read.schema(stream.schema).parquet(spot)
    except Exception as e:
        if "PATH_NOT_FOUND" not in str(e):
            raise
        return spark.read.schema(stream.schema).parquet(f"{base}/out")


def tumbling(events: DataFrame, every: str = "1 day") -> DataFrame:
    return events.groupBy(F.window("ts", every).alias("win")).agg(F.count(F.lit(1)).alias("n")).select(F.col("win.start").alias("start"), "n")


def sliding(events: DataFrame, size: str = "2 days", step: str = "1 day") -> DataFrame:
    return events.groupBy(F.window("ts", size, step).alias("win")).agg(F.count(F.lit(1)).alias("n")).select(F.col("win.start").alias("start"), "n")


def sessions(events: DataFrame, gap: str = "12 hours") -> DataFrame:
    return events.groupBy("user_id", F.session_window("ts", gap).alias("win")).agg(F.count(F.lit(1)).alias("n")).select("user_id", F.col("win.start").alias("start"), "n")


def delayed(events: DataFrame, days: int = 3) -> DataFrame:
    """Every tenth event arrives late: ``arrival`` orders the replay."""
    late = F.col("event_id") % 10 == 0
    return events.withColumn("arrival", F.when(late, F.col("ts") + F.expr(f"interval {days} days")).otherwise(F.col("ts")))


class LiveWeights(StatefulProcessor):
    """Leaves per root; each batch emits the roots whose weight changed, with the weight before and after."""

    def init(self, handle: StatefulProcessorHandle) -> None:
        self.weight = handle.getValueState("weight", "w long")

    def handleInputRows(self, key, rows: Iterator[pd.DataFrame], timers) -> Iterator[pd.DataFrame]:
        old = self.weight.get()[0] if self.weight.exists() else 0
        new = old + sum(int(r["change"].sum()) for r in rows)
        if new != old:
            self.weight.update((new,))
            yield pd.DataFrame({"vtx": [key[0]], "w_old": [old], "w_new": [new]})

    def close(self) -> None:
        pass


def weight_stream(changes: DataFrame) -> DataFrame:
    """(vtx, w_old, w_new) from a stream of (vtx, change): +1 for a leaf that came, -1 for one that went."""
    return changes.groupBy("vtx").transformWithStateInPandas(LiveWeights(), "vtx long, w_old long, w_new long", "Update", "None")


def by_arrival(events: DataFrame, path: str, days: int = 5) -> int:
    """Write events as files of ``days`` arrival days each, in the order of arrival; the number of files."""
    first = events.agg(F.min("arrival")).first()[0]
    number = F.floor(F.datediff(F.col("arrival"), F.lit(first)) / days).cast("int")
    held = cut_lineage(events.withColumn("chunk", number), "arrivals")
    last = held.agg(F.max("chunk")).first()[0]
    for k in range(last + 1):
        held.filter(F.col("chunk") == k).drop("chunk", "arrival").coalesce(1).write.mode("append").parquet(path)
    return last + 1


def one_file_a_batch(spark: SparkSession, path: str, schema: str) -> DataFrame:
    return spark.readStream.schema(schema).option("maxFilesPerTrigger", 1).parquet(path)


class StreamBalancer:
    """Repartition inside foreachBatch when the load deviates too far.

    What holds after batch k (weights and parts, and a row of the log) is written under its number at ``path``; a batch whose
    result is there whole is not applied again, and a new balancer at the same path goes on from the last one. ``edges`` gives
    the edge changes (src, dst, change) of a batch, if its adjacency changes too.
    """

    def __init__(self, gv: DataFrame, ge: DataFrame, part: DataFrame, cfg: RepartitionConfig, path: str, edges=None):
        self.spark, self.cfg, self.path, self.edges = gv.sparkSession, cfg, path, edges
        if self.latest() is None:
            self._keep(-1, gv.join(part.select("vtx", "p"), "vtx").select("vtx", F.col("w").cast("long").alias("w"), "p"), ge, False, 0)

    def _whole(self, pattern: str) -> list[str]:
        spot = self.spark._jvm.org.apache.hadoop.fs.Path(f"{self.path}/log/{pattern}/_SUCCESS")
        found = spot.getFileSystem(self.spark._jsc.hadoopConfiguration()).globStatus(spot)
        return [f.getPath().getParent().getName() for f in found or []]

    def latest(self) -> int | None:
        return max((int(n.split("=")[1]) for n in self._whole("batch=*")), default=None)

    def _keep(self, number: int, state: DataFrame, ge: DataFrame, due: bool, moved: int) -> None:
        state.write.mode("overwrite").parquet(f"{self.path}/state/batch={number}")
        ge.select("src", "dst", "w").write.mode("overwrite").parquet(f"{self.path}/edges/batch={number}")
        row = self.spark.createDataFrame([(number, due, int(moved))], "number int, repartitioned boolean, moved long")
        row.coalesce(1).write.mode("overwrite").parquet(f"{self.path}/log/batch={number}")

    def state(self, number: int | None = None) -> DataFrame:
        """(vtx, w, p) after a batch, the last one by default."""
        return self.spark.read.parquet(f"{self.path}/state/batch={self.latest() if number is None else number}")

    def log(self) -> DataFrame:
        return self.spark.read.schema("number int, repartitioned boolean, moved long").parquet(f"{self.path}/log").filter("number >= 0").select("number", "repartitioned", "moved")

    def __call__(self, changes: DataFrame, number: int) -> None:
        last = self.latest()
        if last is not None and last >= number:
            return
        old = self.state(last)
        ge = self.spark.read.parquet(f"{self.path}/edges/batch={last}")
        if self.edges is not None:
            more = self.edges(changes).groupBy("src", "dst").agg(F.sum("change").alias("change"))
            ge = ge.join(more, ["src", "dst"], "full").select("src", "dst", (F.coalesce("w", F.lit(0)) + F.coalesce("change", F.lit(0))).cast("long").alias("w")).filter("w > 0")
        delta = changes.groupBy("vtx").agg(F.sum("change").alias("change"))
        now = cut_lineage(old.join(delta, "vtx", "left").select("vtx", (F.col("w") + F.coalesce("change", F.lit(0))).cast("long").alias("w"), "p"), "live")
        gv, part = now.select("vtx", "w"), now.select("vtx", "p")
        due, moved = bool(R.needs_repartition(gv, part, self.cfg.p, self.cfg.threshold).first()["needed"]), 0
        if due:
            new = cut_lineage(R.repartition(gv, ge, part, self.cfg), "live")
            moved = R.plan_moves(gv, part, new).agg(F.coalesce(F.sum("w"), F.lit(0))).first()[0]
            now = gv.join(new, "vtx").select("vtx", "w", "p")
        self._keep(number, now, ge, due, moved)
