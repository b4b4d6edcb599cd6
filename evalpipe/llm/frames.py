"""Shared plumbing: Arrow text buffers, byte-bounded chunks, intermediate tables in the shared folder."""

from __future__ import annotations

import atexit
import contextlib
import tempfile
import uuid
from collections.abc import Callable, Iterable, Iterator

import numpy as np
import pyarrow as pa
import pyarrow.compute as pc
from pyspark.sql import DataFrame, SparkSession
from pyspark.sql import functions as F
from pyspark.sql import types as T

#: Bytes of text handled at once by the vectorised kernels; temporaries are about 40 times that.
CHUNK_BYTES = 1 << 20


def text_buffer(arr: pa.Array) -> tuple[np.ndarray, np.ndarray]:
    """UTF-8 bytes of a string array and its n+1 offsets, counted from 0; null is empty."""
    if isinstance(arr, pa.ChunkedArray):
        arr = arr.combine_chunks()
    if arr.null_count:
        arr = pc.fill_null(arr, pa.scalar(b"" if pa.types.is_binary(arr.type) else "", arr.type))
    wide = pa.types.is_large_string(arr.type) or pa.types.is_large_binary(arr.type)
    n = len(arr)
    if n == 0:
        return np.zeros(0, np.uint8), np.zeros(1, np.int64)
    off = np.frombuffer(arr.buffers()[1], np.int64 if wide else np.int32)[arr.offset : arr.offset + n + 1].astype(np.int64)
    data = arr.buffers()[2]
    buf = np.frombuffer(data, np.uint8)[off[0] : off[-1]] if data is not None and off[-1] > off[0] else np.zeros(0, np.uint8)
    return buf, off - off[0]


def chunks(off: np.ndarray, most: int = CHUNK_BYTES) -> Iterator[tuple[int, int]]:
    """Row ranges of at most `most` bytes, one row at least."""
    lo, n = 0, len(off) - 1
    while lo < n:
        hi = max(lo + 1, int(np.searchsorted(off, off[lo] + most, "right")) - 1)
        yield lo, min(hi, n)
        lo = min(hi, n)


def free_of(df: DataFrame, names: Iterable[str]) -> DataFrame:
    """Drops input columns whose names an output column takes (names are compared without case)."""
    taken = {n.lower() for n in names}
    clash = [i for i, c in enumerate(df.columns) if c.lower() in taken]
    if not clash:
        return df
    keep = [c for i, c in enumerate(df.columns) if i not in clash]
    return df.select(*[F.col(f"`{c}`") for c in keep])


def append(df: DataFrame, fields: list[T.StructField], fn: Callable[[Iterator[pa.RecordBatch]], Iterator[pa.RecordBatch]]) -> DataFrame:
    return df.mapInArrow(fn, T.StructType([*df.schema.fields, *fields]))


#: A group with more than this part of all rows is joined by broadcast: there are at most so many.
HOT_GROUPS = 10_000


def with_groups(rows: DataFrame, groups: DataFrame, on: list[str], count: str, total: int) -> DataFrame:
    """Left join of rows with a row a group, spread evenly however large a group is. Groups of more than a 10,000th of all
    `total` rows, hence less than 10,000 of them, are broadcast; their rows then take a salt, so that the shuffle for all
    others spreads them too. groups: on, count and further columns."""
    vals = [c for c in groups.columns if c not in on]
    big = F.col(count) * HOT_GROUPS > total
    hot = groups.where(big).select(*on, *[F.col(c).alias(f"__hot_{c}") for c in vals])
    salt = F.when(F.col(f"__hot_{count}").isNull(), F.lit(0).cast("long")).otherwise(F.monotonically_increasing_id() + 1)
    x = rows.join(F.broadcast(hot), on, "left").withColumn("__salt", salt)
    zero = F.pmod(F.col(count), F.lit(1)).cast("long")  # a literal would be taken out of the join's keys, and the salt with it
    y = x.join(groups.where(~big).withColumn("__salt", zero), [*on, "__salt"], "left")
    return y.select(*rows.columns, *[F.coalesce(f"__hot_{c}", c).alias(c) for c in vals])


def shared_dir(spark: SparkSession) -> str:
    """The shared folder of spark.checkpoint.dir; one of our own only where it is unset (tests)."""
    d = spark.conf.get("spark.checkpoint.dir", None) or spark.sparkContext.getConf().get("spark.checkpoint.dir")
    if not d:
        global _own
        _own = _own or tempfile.mkdtemp(prefix="evalpipe-")
        d = f"file://{_own}"
    return d.rstrip("/")


_own = ""


def _rm(spark: SparkSession, path: str) -> None:
    try:
        jvm = spark.sparkContext._jvm
        p = jvm.org.apache.hadoop.fs.Path(path)
        p.getFileSystem(spark.sparkContext._jsc.hadoopConfiguration()).delete(p, True)
    except Exception:  # the session may be gone at exit; the folder is temporary
        pass


#: Removes the shuffle files of an execution when it ends; otherwise they stay until the driver collects its garbage.
RELEASE = "spark.sql.classic.shuffleDependency.fileCleanup.enabled"


@contextlib.contextmanager
def shuffles_released(spark: SparkSession) -> Iterator[None]:
    """What is executed inside leaves no shuffle files; a frame that is run again is planned, and shuffled, anew."""
    before = spark.conf.get(RELEASE, None)
    spark.conf.set(RELEASE, "true")
    try:
        yield
    finally:
        spark.conf.unset(RELEASE) if before is None else spark.conf.set(RELEASE, before)


class Scratch:
    """Tables written to the shared folder to cut lineage; drop() removes those that nothing reads any more. The shuffle files
    behind a table go as soon as it is written, so that a chain of tables needs the disk of its largest step, not of their sum."""

    def __init__(self, spark: SparkSession):
        self.spark, self.root, self.n = spark, f"{shared_dir(spark)}/evalpipe-{uuid.uuid4().hex}", 0
        atexit.register(_rm, spark, self.root)

    def path(self, name: str) -> str:
        self.n += 1
        return f"{self.root}/{self.n:03d}-{name}"

    def keep(self, df: DataFrame, name: str) -> DataFrame:
        p = self.path(name)
        with shuffles_released(self.spark):
            df.write.option("compression", "zstd").parquet(p)
        out = self.spark.read.schema(df.schema).parquet(p)
        out._evalpipe_path = p
        return out

    def drop(self, *dfs: DataFrame | str) -> None:
        for d in dfs:
            _rm(self.spark, d if isinstance(d, str) else d._evalpipe_path)
