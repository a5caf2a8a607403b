"""Reading silo exports and writing results."""

from __future__ import annotations

from collections.abc import Mapping

from pyspark.sql import DataFrame, SparkSession
from pyspark.sql import functions as F

from .silos import SiloedRelation, align


def read_silos(spark: SparkSession, paths: Mapping[int, str], kind: str = "parquet", schema: str | None = None, **options: str) -> SiloedRelation:
    """One source per silo: parquet, orc, csv or json. Text formats need a schema."""
    if kind in ("csv", "json") and not schema:
        raise ValueError(f"{kind} needs a schema")

    def one(path: str) -> DataFrame:
        reader = spark.read.format(kind).options(**options)
        return (reader.schema(schema) if schema else reader).load(path)

    return align({i: one(p) for i, p in paths.items()})


def read_jdbc_silos(spark: SparkSession, urls: Mapping[int, str], table: str, **options: str) -> SiloedRelation:
    """Remote silos by JDBC (needs the database's driver on the class path)."""
    return align({i: spark.read.format("jdbc").options(url=u, dbtable=table, **options).load() for i, u in urls.items()})


def save_fds(fds: DataFrame, path: str, run_id: str) -> None:
    """The FD catalogue, partitioned by run."""
    fds.withColumn("run_id", F.lit(run_id)).write.mode("append").partitionBy("run_id").parquet(path)


def load_fds(spark: SparkSession, path: str, run_id: str | None = None) -> DataFrame:
    found = spark.read.parquet(path)
    return found.where(F.col("run_id") == run_id) if run_id else found


def save_report(frame: DataFrame, path: str, kind: str = "json") -> None:
    frame.write.mode("overwrite").format(kind).save(path)
