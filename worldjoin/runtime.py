"""Session helpers: the shared folder, tables that cut lineage, release of finished shuffles."""

from __future__ import annotations

import tempfile
import uuid

from pyspark.sql import DataFrame, SparkSession


ARROW_ROWS = "spark.sql.execution.arrow.maxRecordsPerBatch"
CLEAN_SHUFFLES = "spark.sql.classic.shuffleDependency.fileCleanup.enabled"
#: Edges that one task may hold to settle a graph at once (32 MB of ends); larger graphs are settled in rounds.
HELD = 2_000_000


def shared_dir(spark: SparkSession) -> str:
    """The folder all executors share: the one the cluster names in spark.checkpoint.dir. Where it is unset, a temporary one in local mode (tests); an error on a cluster."""
    found = spark.conf.get("spark.checkpoint.dir", None)
    if not found:
        jvm_dir = spark.sparkContext._jsc.sc().getCheckpointDir()
        found = jvm_dir.get() if jvm_dir.isDefined() else None
    if not found:
        if not spark.sparkContext.master.startswith("local") or spark.sparkContext.master.startswith("local-cluster"):
            raise ValueError("set spark.checkpoint.dir to a folder that all executors share")
        found = "file://" + tempfile.mkdtemp(prefix="worldjoin-")
        spark.sparkContext.setCheckpointDir(found)
    return found.rstrip("/")


def table(df: DataFrame, name: str = "t", batch_rows: int | None = None) -> DataFrame:
    """df written as Parquet in the shared folder and read again: lineage is cut and the rows outlive lost executors. batch_rows: rows that pass to a Python task at a time, for large rows."""
    spark = df.sparkSession
    path = f"{shared_dir(spark)}/worldjoin/{name}-{uuid.uuid4().hex}"
    own = {CLEAN_SHUFFLES: "true"}  # shuffle files of this job go when its table is written
    if batch_rows:
        own[ARROW_ROWS] = str(batch_rows)
    before = {k: spark.conf.get(k, None) for k in own}
    for k, v in own.items():
        spark.conf.set(k, v)
    try:
        df.write.parquet(path)
    finally:
        for k, v in before.items():
            spark.conf.unset(k) if v is None else spark.conf.set(k, v)
    out = spark.read.schema(df.schema).parquet(path)
    out._worldjoin_path = path
    return out


def drop(*tables: DataFrame) -> None:
    """Delete tables made by `table` that no later step reads."""
    for t in tables:
        path = getattr(t, "_worldjoin_path", None)
        if path:
            spark = t.sparkSession
            jvm = spark.sparkContext._jvm
            p = jvm.org.apache.hadoop.fs.Path(path)
            p.getFileSystem(spark.sparkContext._jsc.hadoopConfiguration()).delete(p, True)


def by_cores(df: DataFrame, key: str) -> DataFrame:
    """df in three parts for each core by hash of key: for few bytes that mean much work, which Spark would put into one task."""
    return df.repartition(3 * df.sparkSession.sparkContext.defaultParallelism, key)


def parts_for(spark: SparkSession, total: int, per_part: int) -> int:
    """Number of hash parts so that none of them gets much over per_part of total; never under the session's shuffle partitions."""
    return max(int(spark.conf.get("spark.sql.shuffle.partitions")), -(-int(total or 0) // per_part), 1)
