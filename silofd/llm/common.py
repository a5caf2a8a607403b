"""Shared plumbing: Arrow mapping, durable intermediate tables, small checks."""

from __future__ import annotations

import tempfile
import uuid
from collections.abc import Callable, Iterator

import pyarrow as pa
from pyspark.sql import Column, DataFrame, SparkSession
from pyspark.sql import functions as F
from pyspark.sql import types as T
from pyspark.sql.pandas.types import to_arrow_schema

SLICE_ROWS = 256
HOT_SHARE = 4096
MARK_BITS = 1 << 25


def scratch(spark: SparkSession, tag: str) -> str:
    """A fresh path in the folder that all executors share.

    The folder is the session's ``spark.checkpoint.dir``. Where that is unset a local session (tests) gets
    a temporary one; a cluster, whose executors could not read it, gets an error.
    """
    base = spark.conf.get("spark.checkpoint.dir", None) or spark.sparkContext.getCheckpointDir()
    if not base:
        if not spark.sparkContext.master.startswith("local"):
            raise RuntimeError("set spark.checkpoint.dir to a folder that driver and executors share")
        base = tempfile.mkdtemp(prefix="silofd-")
        spark.sparkContext.setCheckpointDir(base)
    return f"{base.rstrip('/')}/{tag}-{uuid.uuid4().hex}"


def written(df: DataFrame, tag: str) -> DataFrame:
    """Write to the shared folder and read back: cuts lineage and survives lost executors."""
    path = scratch(df.sparkSession, tag)
    df.write.parquet(path)
    return df.sparkSession.read.schema(df.schema).parquet(path)


def require(df: DataFrame, *columns: str) -> None:
    """Fail early, by name, when an input column is missing or ambiguous."""
    for c in columns:
        if df.columns.count(c) != 1:
            raise ValueError(f"column {c!r} must occur once among {df.columns}")


def arrow_map(df: DataFrame, columns: list[str], schema: str | T.StructType, fn: Callable[..., dict[str, list]]) -> DataFrame:
    """Apply ``fn(list, list, ...) -> {column: list}`` to slices of the given columns.

    ``fn`` may be a factory marked with ``per_task = True``: it is then called once per task and
    returns the function (for automata and caches that should live as long as the task).
    """
    require(df, *columns)
    struct = schema if isinstance(schema, T.StructType) else T._parse_datatype_string(schema)
    arrow = to_arrow_schema(struct)

    def run(batches: Iterator[pa.RecordBatch]) -> Iterator[pa.RecordBatch]:
        work = fn() if getattr(fn, "per_task", False) else fn
        for batch in batches:
            for at in range(0, batch.num_rows, SLICE_ROWS):
                piece = batch.slice(at, SLICE_ROWS)
                yield pa.RecordBatch.from_pydict(work(*(c.to_pylist() for c in piece.columns)), schema=arrow)

    return df.select(*columns).mapInArrow(run, struct)


def per_task(factory: Callable) -> Callable:
    factory.per_task = True
    return factory


def join_by_key(rows: DataFrame, keyed: DataFrame, key: str, size: str, total: int, how: str = "inner") -> DataFrame:
    """``rows`` with the columns of ``keyed``, which has one row per ``key`` and how many rows hold it in ``size``.

    Fewer than ``HOT_SHARE`` keys can hold more than a ``HOT_SHARE``-th of ``total`` rows each. They are broadcast, so
    their rows stay where they lie; all other keys, none of them hot, meet in a shuffle. ``how`` is inner or left."""
    heavy = F.col(size) * HOT_SHARE > total
    hot = keyed.where(heavy)
    rest = rows.join(F.broadcast(hot.select(key)), key, "left_anti").join(keyed.where(~heavy).hint("merge"), key, how)
    return rows.join(F.broadcast(hot), key).unionByName(rest)


def _mark(key: str) -> Column:
    return F.pmod(F.xxhash64(key), F.lit(MARK_BITS)) + 1


def marks(keys: DataFrame, key: str) -> DataFrame:
    """A bitmap over hashes of the keys: at most ``MARK_BITS`` bits (4 MB) however many they are."""
    place = keys.select(_mark(key).alias("p"))
    return place.groupBy(F.bitmap_bucket_number("p").alias("_bucket")).agg(F.bitmap_construct_agg(F.bitmap_bit_position("p")).alias("_bits"))


def with_mark(rows: DataFrame, found: DataFrame, key: str) -> DataFrame:
    """Adds ``marked``: true for every row whose key is among those of ``marks``, and by chance for a few others."""
    at = F.bitmap_bit_position(_mark(key))
    byte = F.conv(F.hex(F.substr("_bits", (F.floor(at / 8) + 1).cast("int"), F.lit(1))), 16, 10).cast("long")
    joined = rows.join(F.broadcast(found), F.bitmap_bucket_number(_mark(key)) == F.col("_bucket"), "left")
    return joined.withColumn("marked", F.coalesce(F.getbit(byte, (at % 8).cast("int")) == 1, F.lit(False))).drop("_bucket", "_bits")


def _path(spark: SparkSession, path: str):
    found = spark.sparkContext._jvm.org.apache.hadoop.fs.Path(path)
    return found.getFileSystem(spark.sparkContext._jsc.hadoopConfiguration()), found


def touch(spark: SparkSession, path: str) -> None:
    """An empty file, made in one step: a durable mark that something is complete."""
    system, found = _path(spark, path)
    system.create(found, True).close()


def names_in(spark: SparkSession, path: str) -> list[str]:
    """Names of what a folder holds (nothing if there is no such folder)."""
    system, found = _path(spark, path)
    return sorted(x.getPath().getName() for x in system.listStatus(found)) if system.exists(found) else []
