"""Pieces that several operators share: a place for intermediate tables, and ranks without one task per group."""

from __future__ import annotations

import ctypes
import re
import tempfile
import uuid
from collections.abc import Callable, Iterator
from contextlib import contextmanager

import pyarrow as pa
from pyspark.sql import Column, DataFrame, SparkSession, Window
from pyspark.sql import functions as F


def shared_dir(spark: SparkSession) -> str:
    """The folder that driver and executors share, as the session names it; a temporary one only where none is named and all run on one machine."""
    found = spark.conf.get("spark.checkpoint.dir", None) or spark.sparkContext.getCheckpointDir()
    if not found:
        if not re.fullmatch(r"local(\[[^]]*\])?", spark.sparkContext.master):
            raise ValueError("name a folder that driver and executors share in spark.checkpoint.dir")
        found = tempfile.mkdtemp(prefix="segsieve-")
        spark.sparkContext.setCheckpointDir(found)
        found = spark.sparkContext.getCheckpointDir()
    return found.rstrip("/")


_WRITTEN: list[str] = []


def written(df: DataFrame, name: str) -> DataFrame:
    """df as a table in the shared folder: cuts the lineage, and survives the loss of any executor. `forget` removes such tables. A table that `written` gave is returned as it is."""
    if "shared_path" in vars(df):
        return df
    path = f"{shared_dir(df.sparkSession)}/{name}-{uuid.uuid4().hex}"
    _WRITTEN.append(path)
    df.write.parquet(path)
    out = df.sparkSession.read.schema(df.schema).parquet(path)
    out.shared_path = path
    return out


def read_back(name: str, spark: SparkSession) -> DataFrame:
    """The latest intermediate table of that name in this process."""
    return spark.read.parquet(next(p for p in reversed(_WRITTEN) if p.rsplit("/", 1)[1].startswith(f"{name}-")))


def forget(spark: SparkSession, start: int = 0, keep: list[str] | None = None) -> int:
    """Deletes the intermediate tables and folders of this process, once no DataFrame that rests on them is needed; their number."""
    jvm, conf = spark.sparkContext._jvm, spark.sparkContext._jsc.hadoopConfiguration()
    gone = [p for p in _WRITTEN[start:] if p not in (keep or [])]
    _WRITTEN[start:] = [p for p in _WRITTEN[start:] if p in (keep or [])]
    n = 0
    for p in gone:
        path = jvm.org.apache.hadoop.fs.Path(p)
        n += path.getFileSystem(conf).delete(path, True)
    return n


def known_folder(path: str) -> str:
    """A folder that `forget` will remove, with whatever lost attempts left in it."""
    _WRITTEN.append(path)
    return path


@contextmanager
def passing(spark: SparkSession) -> Iterator[Callable[[DataFrame], DataFrame]]:
    """Tables written inside are deleted at the end, but for those given to the function that it yields."""
    start, keep = len(_WRITTEN), []

    def kept(table: DataFrame) -> DataFrame:
        keep.append(table.shared_path)
        return table

    try:
        yield kept
    finally:
        forget(spark, start, keep)


#: Rows of an Arrow batch where rows hold whole texts.
BATCH_ROWS = 500


@contextmanager
def batches_of(spark: SparkSession, rows: int = BATCH_ROWS) -> Iterator[None]:
    """Arrow batches of at most so many rows for the jobs that run inside: for rows that may be long."""
    key = "spark.sql.execution.arrow.maxRecordsPerBatch"
    before = spark.conf.get(key)
    spark.conf.set(key, str(min(rows, int(before)) if int(before) > 0 else rows))
    try:
        yield
    finally:
        spark.conf.set(key, before)


def trimmed() -> None:
    """Gives back to the system what this process holds but does not use."""
    pa.default_memory_pool().release_unused()
    if trim := getattr(ctypes.CDLL(None), "malloc_trim", None):
        trim(0)


def tidied(run: Callable[[Iterator[pa.RecordBatch]], Iterator[pa.RecordBatch]]) -> Callable[[Iterator[pa.RecordBatch]], Iterator[pa.RecordBatch]]:
    """The same Arrow function; at the end of a task its worker, which lives on for other tasks, is trimmed."""

    def tidy(batches: Iterator[pa.RecordBatch]) -> Iterator[pa.RecordBatch]:
        try:
            yield from run(batches)
        finally:
            trimmed()

    return tidy


@contextmanager
def shuffles_go(spark: SparkSession) -> Iterator[None]:
    """What the jobs that run inside have shuffled is deleted when each ends, not when the driver next collects garbage."""
    key = "spark.sql.classic.shuffleDependency.fileCleanup.enabled"
    before = spark.conf.get(key)
    spark.conf.set(key, "true")
    try:
        yield
    finally:
        spark.conf.set(key, before)


def free(df: DataFrame, name: str) -> str:
    """The name, lengthened until no column of df has it."""
    taken = {c.lower() for c in df.columns}
    while name.lower() in taken:
        name += "_"
    return name


def place_of(*ids: str) -> Column:
    """The row's place in the input, as text, where an id is null; null elsewhere. Written tables keep it."""
    none = F.lit(False)
    for k in ids:
        none = none | F.col(k).isNull()
    return F.when(none, F.monotonically_increasing_id().cast("string"))


def unused(df: DataFrame, name: str) -> str:
    """The name, if no column of df has it; an error otherwise."""
    if name.lower() in {c.lower() for c in df.columns}:
        raise ValueError(f"there is a column {name} already; name another by `out`")
    return name


def mark_of(text: str) -> Column:
    """16 bytes that stand for a text in joins."""
    return F.unhex(F.md5(F.col(text).cast("binary")))


def utf8_size(text: Column) -> Column:
    """Bytes of the UTF-8 form; none for null."""
    return F.coalesce(F.octet_length(text), F.lit(0)).cast("long")


def fine_bucket(hex_digest: Column, buckets: int) -> Column:
    """0 to buckets - 1 by the first 32 bits of a hex digest; never falls as the digest rises."""
    return F.floor(F.conv(F.substring(hex_digest, 1, 8), 16, 10).cast("double") * buckets / 2.0**32).cast("long")


def ranked(df: DataFrame, group: list[str], bucket: str, order: list[str], rank: str = "rank", total: str = "total") -> DataFrame:
    """Adds the 0-based rank of each row in its group, and the group's size, however large a group is.

    `bucket` must never fall along `order`. Rows are dealt by (group, bucket), so that a group's rows go to as
    many tasks as it has buckets; only one count per (group, bucket) meets the others of its group. Group and bucket
    columns must hold no null.
    """
    keys = [*group, bucket]
    before = Window.partitionBy(*group).orderBy(bucket).rowsBetween(Window.unboundedPreceding, -1)
    counts = df.groupBy(*keys).agg(F.count(F.lit(1)).alias("_n"))
    offsets = counts.select(
        *keys,
        F.coalesce(F.sum("_n").over(before), F.lit(0)).alias("_before"),
        F.sum("_n").over(Window.partitionBy(*group)).alias(total),
    )
    inner = F.row_number().over(Window.partitionBy(*keys).orderBy(*order)) - 1
    return (
        df.withColumn("_inner", inner)
        .join(offsets, keys)
        .withColumn(rank, (F.col("_before") + F.col("_inner")).cast("long"))
        .drop("_inner", "_before")
    )
