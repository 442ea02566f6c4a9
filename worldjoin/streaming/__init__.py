"""Structured Streaming: arriving instances, windows of arriving relations, upkeep of canopies. Every query runs to the end of its source and stops."""

from __future__ import annotations

import uuid
from collections.abc import Callable

import pandas as pd
from pyspark.sql import DataFrame, SparkSession
from pyspark.sql import functions as F
from pyspark.sql import types as T
from pyspark.sql.streaming.state import GroupState, GroupStateTimeout

from worldjoin.functions.similarity import InstanceSim
from worldjoin.operators import blocking, canopy
from worldjoin.runtime import drop, shared_dir, table

EVENTS = "event_id long, ts timestamp_ntz, user_id long, event_type string, value double, props string"


#: Files that the events arrive in: a stream takes one for each micro-batch.
ARRIVALS = 5


def arrivals(spark: SparkSession, sf_dir: str, late: int = 0, repeated: int = 0) -> str:
    """Folder of the events in ARRIVALS files, one for each stretch of time, in order of arrival. late: every late-th event (by id) comes
    two files later, when a watermark may have passed it; repeated: every such event comes a second time with the next file."""
    where = f"{shared_dir(spark)}/worldjoin/arrivals-{uuid.uuid4().hex}"
    rows = spark.read.schema(EVENTS).parquet(f"{sf_dir}/events.parquet").withColumn("at", F.expr(SECONDS))
    ends = rows.agg(F.min("at"), F.max("at")).first()
    lo, hi = (ends[0] or 0), (ends[1] or 0)
    file = F.floor((F.col("at") - lo) * ARRIVALS / (hi - lo + 1)).cast("int")
    rows = rows.withColumn("file", F.least(F.lit(ARRIVALS - 1), file + 2 * (F.col("event_id") % late == 0).cast("int")) if late else file)
    if repeated:
        again = rows.where(F.col("event_id") % repeated == 0).withColumn("file", F.least(F.lit(ARRIVALS - 1), F.col("file") + 1))
        rows = rows.unionByName(again)
    for k in range(ARRIVALS):
        rows.where(F.col("file") == k).drop("at", "file").coalesce(1).write.mode("append").parquet(where)
    return where


SECONDS = "timestampdiff(SECOND, TIMESTAMP_NTZ'1970-01-01 00:00:00', ts)"


def source(spark: SparkSession, sf_dir: str, late: int = 0, repeated: int = 0) -> DataFrame:
    """The arriving events as a file stream of several micro-batches; `ts` becomes a zoned timestamp, as watermarks need."""
    df = spark.readStream.schema(EVENTS).option("maxFilesPerTrigger", 1).parquet(arrivals(spark, sf_dir, late, repeated))
    return df.withColumn("ts", df["ts"].cast("timestamp")) if "ts" in df.columns else df


def finish(stream: DataFrame, mode: str = "append", each: Callable[[DataFrame, int], None] | None = None) -> DataFrame:
    """Run to the end of the source and give the rows as a table in the shared folder (written once for each batch, whatever is retried)."""
    spark = stream.sparkSession
    where = f"{shared_dir(spark)}/worldjoin/stream-{uuid.uuid4().hex}"

    def keep(df: DataFrame, batch: int) -> None:
        df.write.mode("overwrite").parquet(f"{where}/out/batch={batch}")

    q = stream.writeStream.outputMode(mode).foreachBatch(each or keep).option("checkpointLocation", f"{where}/state").trigger(availableNow=True).start()
    q.awaitTermination()
    if each:
        return spark.createDataFrame([], stream.schema)
    out = spark.read.schema(T.StructType([*stream.schema.fields, T.StructField("batch", T.IntegerType())])).parquet(f"{where}/out")
    return out.where(F.col("batch") == out.agg(F.max("batch")).first()[0]).drop("batch") if mode == "complete" else out.drop("batch")


def tumbling(events: DataFrame, width: str = "7 days") -> DataFrame:
    w = F.window("ts", width)
    return events.groupBy(w.alias("w"), "event_type").agg(F.count("*").alias("n"), F.round(F.sum("value"), 2).alias("total")).select(F.col("w.start").alias("start"), "event_type", "n", "total")


def sliding(events: DataFrame, width: str = "14 days", step: str = "7 days") -> DataFrame:
    return events.groupBy(F.window("ts", width, step).alias("w")).agg(F.count("*").alias("n")).select(F.col("w.start").alias("start"), "n")


def sessions(events: DataFrame, gap: str = "2 days") -> DataFrame:
    return events.groupBy(F.session_window("ts", gap).alias("w"), "user_id").agg(F.count("*").alias("n")).select(F.col("w.start").alias("start"), F.col("w.end").alias("stop"), "user_id", "n")


def deduplicated(events: DataFrame, delay: str = "30 days") -> DataFrame:
    return events.withWatermark("ts", delay).dropDuplicatesWithinWatermark(["event_id"])


def with_entities(events: DataFrame, entities: DataFrame) -> DataFrame:
    """Arriving rows joined to stored entities (truth ids of their members stand for users)."""
    return events.join(entities, "user_id")


def interval_join(events: DataFrame, within: str = "1 hour") -> DataFrame:
    """Purchases within an hour of a click by the same user: both sides are streams with watermarks."""
    a = events.where("event_type = 'click'").select(F.col("user_id").alias("u"), F.col("ts").alias("t0"), F.col("event_id").alias("click")).withWatermark("t0", "1 day")
    b = events.where("event_type = 'purchase'").select("user_id", "ts", "event_id").withWatermark("ts", "1 day")
    return a.join(b, F.expr(f"u = user_id AND ts >= t0 AND ts <= t0 + INTERVAL {within}")).select("click", F.col("event_id").alias("purchase"))


def running_counts(events: DataFrame) -> DataFrame:
    """Events of each user so far, one row for each batch that has some: custom state."""

    def step(key, pdfs, state: GroupState):
        n = (state.get[0] if state.exists else 0) + sum(len(p) for p in pdfs)
        state.update((n,))
        yield pd.DataFrame({"user_id": [key[0]], "n": [n]})

    return events.groupBy("user_id").applyInPandasWithState(step, "user_id long, n long", "n long", "update", GroupStateTimeout.NoTimeout)


class CanopyStore:
    """Canopies kept up as instances arrive: draw order is arrival, then hash, so stored centroids never change.

    Each batch compares its instances with the stored ones by blocking keys, claims what stored centroids claim, and elects among
    the rest; a store of all instances in arrival order is equal to one built at once. Everything lies under `path`, one folder a batch: a batch
    writes its own instances, keys, edges and canopies only, a replayed batch writes the same folders again, and another object with the
    same path goes on from what is there. Batches are numbered in order of arrival.
    """

    TABLES = ("instances", "keys", "edges", "canopies")

    def __init__(self, spark: SparkSession, sim: InstanceSim, t1: float, t2: float, keys: Callable[[DataFrame], DataFrame], path: str | None = None):
        self.spark, self.sim, self.t1, self.t2, self.keys = spark, sim, t1, t2, keys
        self.path = path or f"{shared_dir(spark)}/worldjoin/canopies-{uuid.uuid4().hex}"

    def _exists(self, where: str) -> bool:
        fs = self.spark.sparkContext._jvm.org.apache.hadoop.fs.Path(where)
        return fs.getFileSystem(self.spark.sparkContext._jsc.hadoopConfiguration()).exists(fs)

    def _batches(self) -> list[int]:
        """Batches whose last table is complete."""
        if not self._exists(f"{self.path}/canopies"):
            return []
        jvm = self.spark.sparkContext._jvm.org.apache.hadoop.fs
        fs = jvm.Path(self.path).getFileSystem(self.spark.sparkContext._jsc.hadoopConfiguration())
        found = fs.globStatus(jvm.Path(f"{self.path}/canopies/batch=*/_SUCCESS")) or []
        return sorted(int(x.getPath().getParent().getName().split("=")[1]) for x in found)

    def _put(self, name: str, df: DataFrame, batch_id: int) -> DataFrame:
        where = f"{self.path}/{name}/batch={batch_id}"
        df.write.mode("overwrite").parquet(where)
        return self.spark.read.schema(df.schema).parquet(where)

    def _stored(self, name: str, batches: list[int]) -> DataFrame | None:
        paths = [f"{self.path}/{name}/batch={b}" for b in batches]
        return self.spark.read.parquet(*paths) if paths else None

    def add(self, batch: DataFrame, batch_id: int) -> None:
        before = [b for b in self._batches() if b < batch_id]
        place = F.concat(F.lpad(F.lit(str(batch_id)), 9, "0"), F.md5(F.concat(F.lit("7:"), F.col("instance_id").cast("string"))))
        fresh = self._put("instances", batch.withColumn("place", place), batch_id)
        new = self._put("keys", self.keys(fresh), batch_id)
        old_instances, old_keys, old_canopies = (self._stored(n, before) for n in ("instances", "keys", "canopies"))
        every = fresh if old_instances is None else old_instances.unionByName(fresh)
        known = new if old_keys is None else old_keys.unionByName(new)
        pairs = new.select(F.col("id").alias("x"), "key").join(known, "key").where("x <> id").select(F.least("x", "id").alias("src"), F.greatest("x", "id").alias("dst")).distinct()
        edges = self._put("edges", blocking.edges(every, pairs, self.sim, self.t2), batch_id)
        free = fresh
        if old_canopies is not None:  # edges of the batch hold all that link it with stored centroids
            claimed = edges.join(old_canopies, edges.dst == old_canopies.canopy_id, "left_semi").select(F.col("src").alias("instance_id")).distinct()
            free = fresh.join(claimed, "instance_id", "left_anti")
        free = table(free, "free")
        inner = edges.join(free.select(F.col("instance_id").alias("src")), "src", "left_semi").join(free.select(F.col("instance_id").alias("dst")), "dst", "left_semi")
        self._put("canopies", canopy.elect(free, inner, self.t1, order="column:place"), batch_id)
        drop(free)

    def members(self) -> DataFrame:
        done = self._batches()
        return canopy.membership(self._stored("canopies", done), self._stored("edges", done), self.t1)
