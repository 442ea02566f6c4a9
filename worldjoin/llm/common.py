"""Column helpers shared by the operators of this subpackage."""

from __future__ import annotations

import ctypes
import gc
from collections.abc import Callable, Iterator

import pyarrow as pa
from pyspark.sql import Column, DataFrame, SparkSession
from pyspark.sql import functions as F

#: Stands for a missing id where ids are ordered: after every real one.
NO_ID = 2**63 - 1
#: Java form of "no word byte": the ASCII white space that separates words.
WHITE = r"[\x20\x09-\x0D]+"


def read(spark: SparkSession, sf_dir: str, name: str) -> DataFrame:
    return spark.read.parquet(f"{sf_dir}/{name}.parquet")


def body(text: str = "text") -> Column:
    """The text, empty where it is null."""
    return F.coalesce(F.col(text).cast("string"), F.lit(""))


def order_key(doc_id: str = "doc_id") -> Column:
    return F.coalesce(F.col(doc_id).cast("long"), F.lit(NO_ID))


def real_id(col: str) -> Column:
    """Undo order_key: the missing id is null again."""
    return F.when(F.col(col) != NO_ID, F.col(col))


def keyed(docs: DataFrame, doc_id: str = "doc_id", text: str = "text") -> DataFrame:
    """(key, mark, text): order key, content mark and whole text; rows that are equal in both are interchangeable."""
    return docs.select(order_key(doc_id).alias("key"), F.xxhash64(body(text)).alias("mark"), body(text).alias("text"))


def text_bytes(docs: DataFrame, text: str = "text") -> int:
    """UTF-8 bytes of all texts: sizes the number of parts."""
    return docs.agg(F.sum(F.octet_length(body(text)))).first()[0] or 0


def release(collect: bool = True) -> None:
    """Give freed memory back to the system."""
    if collect:
        gc.collect()
    pa.default_memory_pool().release_unused()
    try:
        ctypes.CDLL(None).malloc_trim(0)
    except AttributeError:  # a C library without it
        pass


def settle(spark: SparkSession) -> None:
    """Have the JVM of every executor collect its garbage, and so shrink its heap: what one step has filled would otherwise stay taken beside the Python
    workers of the next. One task for each core, started together, reaches each executor."""
    release()
    cores = spark.sparkContext.defaultParallelism
    spark.range(0, cores, 1, cores).select(F.expr("java_method('java.lang.System', 'gc')")).write.format("noop").mode("overwrite").save()


def tidy(work: Callable) -> Callable:
    """A kernel over batches that gives freed memory back to the system when its task ends: Python workers live on and serve the next stages."""

    def run(batches):
        try:
            yield from work(batches)
        finally:
            release()

    return run


def tidy_group(work: Callable) -> Callable:
    """The same for a kernel over one group."""

    def run(t: pa.Table) -> pa.Table:
        out = work(t)
        release(collect=False)
        return out

    return run


def buffers(batch: pa.RecordBatch) -> Iterator[dict]:
    """Rows of a batch, one at a time; a binary value is a view, not a copy."""
    binary = [pa.types.is_binary(f.type) or pa.types.is_large_binary(f.type) for f in batch.schema]
    for i in range(batch.num_rows):
        yield {f.name: batch.column(j)[i].as_buffer() if b else batch.column(j)[i].as_py() for j, (f, b) in enumerate(zip(batch.schema, binary, strict=True))}
