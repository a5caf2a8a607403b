"""Dependencies over a stream.

Inserts can only break an FD. ``FDStream`` keeps, per attribute set, its distinct tokens with a bitmap of the silos
that hold them, folded batch by batch into versioned tables in the shared folder (a replayed batch rewrites its own version;
versions before the last two go). ``WindowSilos`` makes silos of event-time windows, counts rows that come after the watermark, and lets the
closed windows vote."""

from __future__ import annotations

from collections.abc import Sequence

from pyspark.sql import Column, DataFrame, SparkSession
from pyspark.sql import functions as F
from pyspark.sql import types as T

from silofd.functions.attrs import FD
from silofd.operators.partitions import values_of
from silofd.plans.discover import discover_congenial
from silofd.plans.lattice import Lattice
from silofd.session import removed, shared_path
from silofd.sources.silos import MAX_SILOS, SILO, SiloedRelation, by_time


def token_rows(df: DataFrame, columns: Sequence[str], masks: Sequence[int], silo: Column) -> DataFrame:
    """mask, token (128-bit hash of the canonical bytes), present: one row per silo and distinct value of each set; rows are
    made distinct before they are hashed."""
    relation = SiloedRelation(df.select(*columns, silo.cast("int").alias(SILO)), tuple(columns), MAX_SILOS)
    present = F.call_function("shiftleft", F.lit(1).cast("long"), F.col(SILO)).alias("present")
    return values_of(relation, masks).select("mask", F.md5("value").alias("token"), present)


class FDStream:
    """``start`` returns the streaming query; ``status`` reads the newest state."""

    def __init__(self, spark: SparkSession, columns: Sequence[str], masks: Sequence[int], silo: Column | None = None, home: str | None = None) -> None:
        self.spark, self.columns, self.masks = spark, list(columns), list(masks)
        self.silo, self.home = silo if silo is not None else F.lit(0), home or shared_path(spark, "fd-stream")
        self.schema = "mask long, token string, present long"

    def _version(self, n: int) -> str:
        return f"{self.home}/state/v{n}"

    def fold(self, batch: DataFrame, number: int) -> None:
        new = token_rows(batch, self.columns, self.masks, self.silo)
        if number > 0:
            new = new.unionByName(self.spark.read.schema(self.schema).parquet(self._version(number - 1)))
        new.groupBy("mask", "token").agg(F.bit_or("present").alias("present")).write.mode("overwrite").parquet(self._version(number))
        if number > 1:
            removed(self.spark, self._version(number - 2))

    def start(self, stream: DataFrame):
        return stream.writeStream.option("checkpointLocation", f"{self.home}/checkpoint").trigger(availableNow=True).foreachBatch(self.fold).start()

    def run(self, stream: DataFrame) -> int:
        """Process what is available; the number of the last batch (-1: none)."""
        query = self.start(stream)
        query.awaitTermination()
        progress = query.lastProgress
        return progress["batchId"] if progress else -1

    def counts(self, number: int) -> DataFrame:
        """mask, present, n after a batch."""
        return self.spark.read.schema(self.schema).parquet(self._version(number)).groupBy("mask", "present").agg(F.count(F.lit(1)).alias("n"))

    def status(self, number: int, edges: Sequence[FD]) -> dict[FD, bool]:
        """Which edges still hold on the union."""
        classes = {r["mask"]: r["n"] for r in self.counts(number).groupBy("mask").agg(F.sum("n").alias("n")).collect()}
        return {f: classes.get(f.lhs, 0) == classes.get(f.lhs | 1 << f.rhs, 0) for f in edges}


def window_violations(stream: DataFrame, time: str, width: str, lhs: Sequence[str], rhs: str, late: str = "0 seconds", slide: str | None = None) -> DataFrame:
    """w, lhs, n_values: classes that break lhs -> rhs inside an event-time window; windows are silos. The state of a
    class is the set of its values. Rows later than the watermark are dropped by the engine."""
    win = F.window(time, width, slide) if slide else F.window(time, width)
    values = F.collect_set(F.struct(F.col(rhs)))
    return stream.withWatermark(time, late).groupBy(win.alias("w"), *lhs).agg(F.size(values).cast("long").alias("n_values")).where("n_values > 1")


def session_violations(stream: DataFrame, time: str, gap: str, user: str, rhs: str, late: str = "0 seconds") -> DataFrame:
    """Sessions of a user in which ``rhs`` is not constant."""
    return stream.withWatermark(time, late).groupBy(F.session_window(time, gap).alias("w"), user).agg(F.size(F.collect_set(F.struct(F.col(rhs)))).cast("long").alias("n_values")).where("n_values > 1")


def finished(result: DataFrame, mode: str = "append") -> DataFrame:
    """Runs a streaming result over what is available and returns its last output."""
    spark, home = result.sparkSession, shared_path(result.sparkSession, "stream-result")

    def keep(batch: DataFrame, number: int) -> None:
        batch.write.mode("overwrite").parquet(f"{home}/rows/v={number if mode == 'append' else 0}")

    result.writeStream.outputMode(mode).option("checkpointLocation", f"{home}/checkpoint").trigger(availableNow=True).foreachBatch(keep).start().awaitTermination()
    return spark.read.schema(result.schema).parquet(f"{home}/rows")


class WindowSilos:
    """Rows of a stream, filed by the window of their event time. A row older than the newest time of earlier batches less
    ``late_days`` is late: it is counted and not filed."""

    def __init__(self, spark: SparkSession, time: str, unit: str = "day", late_days: float = 0.0, home: str | None = None) -> None:
        self.spark, self.time, self.unit, self.late_days = spark, time, unit, late_days
        self.home, self.schema = home or shared_path(spark, "windows"), None

    def _read(self) -> DataFrame:
        return self.spark.read.schema(self.schema).parquet(f"{self.home}/rows")

    def _newest(self, number: int):
        if number == 0:
            return None
        return self._read().where((F.col("batch") < number) & ~F.col("late")).agg(F.max(self.time)).first()[0]

    def fold(self, batch: DataFrame, number: int) -> None:
        newest = self._newest(number)
        late = F.lit(False) if newest is None else F.coalesce(F.col(self.time) < F.lit(newest) - F.make_dt_interval(F.lit(0), F.lit(0), F.lit(0), F.lit(86400.0 * self.late_days)), F.lit(False))
        batch.withColumn("late", late).write.mode("overwrite").parquet(f"{self.home}/rows/batch={number}")

    def run(self, stream: DataFrame) -> None:
        self.schema = T.StructType([*stream.schema.fields, T.StructField("late", T.BooleanType()), T.StructField("batch", T.IntegerType())])
        stream.writeStream.option("checkpointLocation", f"{self.home}/checkpoint").trigger(availableNow=True).foreachBatch(self.fold).start().awaitTermination()

    def counts(self) -> DataFrame:
        """n_windows, n_rows, n_late."""
        kept = ~F.col("late")
        window = F.date_trunc(self.unit, F.col(self.time))
        return self._read().agg(F.count_distinct(F.when(kept, window)).alias("n_windows"), F.count_if(kept).alias("n_rows"), F.count_if("late").alias("n_late"))

    def votes(self, columns: Sequence[str], mode: str = "secure", **options):
        """Every window votes on each edge; the FDs valid in all of them."""
        return discover_congenial(by_time(self._read().where("NOT late"), self.time, self.unit, columns), mode, **options)


def level_masks(n: int, max_lhs: int) -> list[int]:
    """Sets that the edges of the first levels need."""
    lattice = Lattice(n, max_lhs)
    return sorted({m for f in lattice.all_edges() for m in (f.lhs, f.lhs | 1 << f.rhs)})
