"""A relation whose rows belong to several silos, and the rules that split a table."""

from __future__ import annotations

from collections.abc import Mapping, Sequence
from dataclasses import dataclass
from functools import reduce

from pyspark.sql import Column, DataFrame, SparkSession
from pyspark.sql import functions as F
from pyspark.sql import types as T

from silofd.functions.tokens import nulls_apart
from silofd.session import materialised

SILO = "silo"
MAX_SILOS = 62
DIGEST_CHARS = 44  # of a SHA-256 in base64


@dataclass(frozen=True)
class SiloedRelation:
    """``df`` has the relation's columns and an int column ``silo`` in 0..m-1. ``held``, if given, has every row once, with the bitmap
    of its silos in ``_held``, where ``df`` repeats it for each of them."""

    df: DataFrame
    columns: tuple[str, ...]
    m: int
    held: DataFrame | None = None

    def __post_init__(self) -> None:
        if not 1 <= self.m <= MAX_SILOS:
            raise ValueError(f"1 to {MAX_SILOS} silos")
        if len(self.columns) > 62:
            raise ValueError("at most 62 columns; choose some")
        if SILO in self.columns:
            raise ValueError("a column may not be named silo")

    @property
    def spark(self) -> SparkSession:
        return self.df.sparkSession

    def part(self, i: int) -> DataFrame:
        return self.df.where(F.col(SILO) == i).select(*self.columns)

    def select(self, *columns: str) -> SiloedRelation:
        held = None if self.held is None else self.held.select("_held", *columns)
        return SiloedRelation(self.df.select(SILO, *columns), tuple(columns), self.m, held)

    def stored(self) -> SiloedRelation:
        """Written once to the shared folder: every level then scans only the columns it needs, and no split is computed again."""
        return SiloedRelation(materialised(self.df.select(SILO, *self.columns), "silos"), self.columns, self.m)

    def nulls_apart(self) -> SiloedRelation:
        """The same relation under NULL <> NULL."""
        marked = self.df.withColumn("_row", F.monotonically_increasing_id())
        return SiloedRelation(nulls_apart(marked, self.columns, "_row").drop("_row"), self.columns, self.m)


def align(parts: Mapping[int, DataFrame]) -> SiloedRelation:
    """Separate sources, one per silo, with one schema (by name and type)."""
    first = parts[min(parts)]
    for i, p in parts.items():
        if dict(p.dtypes) != dict(first.dtypes):
            raise ValueError(f"silo {i} has another schema: {p.dtypes}")
    whole = None
    for number, i in enumerate(sorted(parts)):
        one = parts[i].withColumn(SILO, F.lit(number))
        whole = one if whole is None else whole.unionByName(one)
    return SiloedRelation(whole, tuple(first.columns), len(parts))


def _tie(df: DataFrame) -> Column:
    """Orders rows of equal keys by their values, so that a split is the same every time (maps have no hash)."""
    return F.xxhash64(*[F.col(f"`{f.name}`") for f in df.schema.fields if "map<" not in f.dataType.simpleString()], F.lit(0))


def compacted(df: DataFrame, column: str) -> Column:
    """A string column whose values of ``DIGEST_CHARS`` bytes or more are their SHA-256 in base64, which no shorter value can be: values
    are equal where the texts were, so classes and FDs stay, and a set with a long text moves 44 bytes of it. Other types stay."""
    c = F.col(f"`{column}`")
    if df.schema[column].dataType != T.StringType():
        return c
    return F.when(F.octet_length(c) < DIGEST_CHARS, c).otherwise(F.base64(F.unhex(F.sha2(c, 256)))).alias(column)


def _chunk_numbers(df: DataFrame, m: int, keys: Sequence[str], columns: Sequence[str], compact: bool = False) -> DataFrame:
    """``columns`` and ``_chunk``: ntile(m) over the key order, with no single-task window.

    Range bounds are drawn anew by every job, and adaptive execution numbers tasks by the job at hand. So the ranged rows are
    written once, each with its task and place; counts per task, read from that table (a driver list as
    long as the tasks), then give each row its rank."""
    order = [f"_k{i}" for i in range(len(keys))] + ["_tie"]
    kept = [compacted(df, c) if compact else F.col(f"`{c}`") for c in columns]
    narrow = df.select(*kept, *(F.col(k).alias(o) for k, o in zip(keys, order, strict=False)), _tie(df).alias("_tie"))
    placed = narrow.repartitionByRange(*order).sortWithinPartitions(*order).withColumn("_id", F.monotonically_increasing_id())
    task, place = F.shiftright("_id", 33).cast("int"), F.col("_id").bitwiseAND((1 << 33) - 1)
    table = materialised(placed.select(*columns, task.alias("_task"), place.alias("_place")), "chunks")
    counts = {r["_task"]: r["n"] for r in table.groupBy("_task").agg(F.count(F.lit(1)).alias("n")).collect()}
    before, total = [0] * (max(counts, default=-1) + 1), 0
    for t in range(len(before)):
        before[t] = total
        total += counts.get(t, 0)
    # a constant, folded once per plan; one number per task
    start = F.split(F.lit(",".join(map(str, before or [0]))), ",").cast("array<bigint>")
    rank = F.get(start, F.col("_task")) + F.col("_place")
    small, larger = divmod(total, m)
    edge = larger * (small + 1)
    late = F.lit(larger) + F.floor((rank - edge) / F.lit(max(small, 1)))
    number = F.when(rank < edge, F.floor(rank / F.lit(small + 1))).otherwise(late)
    return table.select(*columns, number.cast("int").alias("_chunk"))


def chunk(df: DataFrame, m: int, keys: Sequence[str], volume: int = 1, columns: Sequence[str] | None = None, compact: bool = False) -> SiloedRelation:
    """Consecutive even chunks by key order; silo i holds chunks i..i+volume-1, cyclically (so silos overlap when volume > 1).
    The rows lie in the shared folder afterwards: nothing is split again, and scans read only the columns they need. ``compact``
    stores long texts as digests."""
    if not 1 <= volume <= m:
        raise ValueError("volume factor must be 1..m")
    cols = tuple(columns or df.columns)
    cut = _chunk_numbers(df, m, keys, cols, compact)
    if volume == 1:
        return SiloedRelation(cut.select(*cols, F.col("_chunk").alias(SILO)), cols, m)
    holders = F.array(*[F.pmod(F.col("_chunk") - k, F.lit(m)).cast("int") for k in range(volume)])
    bits = [F.call_function("shiftleft", F.lit(1).cast("long"), F.pmod(F.col("_chunk") - k, F.lit(m)).cast("int")) for k in range(volume)]
    held = cut.select(*cols, reduce(lambda x, y: x.bitwiseOR(y), bits).alias("_held"))
    return SiloedRelation(cut.select(*cols, F.explode(holders).alias(SILO)), cols, m, held)


def full_copy(df: DataFrame, m: int, columns: Sequence[str] | None = None) -> SiloedRelation:
    """Every silo holds every row."""
    cols = tuple(columns or df.columns)
    return SiloedRelation(df.select(*cols, F.explode(F.sequence(F.lit(0), F.lit(m - 1))).alias(SILO)), cols, m)


def by_hash(df: DataFrame, m: int, keys: Sequence[str], columns: Sequence[str] | None = None) -> SiloedRelation:
    """No sort, no shuffle: the silo is a hash of the key."""
    cols = tuple(columns or df.columns)
    return SiloedRelation(df.select(*cols, F.pmod(F.xxhash64(*keys), F.lit(m)).cast("int").alias(SILO)), cols, m)


def by_value(df: DataFrame, rule: Column, columns: Sequence[str]) -> SiloedRelation:
    """Silos by the value of a public expression (numbered in its order; at most MAX_SILOS values)."""
    keyed = df.withColumn("_v", rule)
    values = [r[0] for r in keyed.select("_v").distinct().orderBy("_v").limit(MAX_SILOS + 1).collect()]
    if len(values) > MAX_SILOS:
        raise ValueError(f"more than {MAX_SILOS} silos")
    number = F.coalesce(*[F.when(F.col("_v").eqNullSafe(F.lit(v)), F.lit(i)) for i, v in enumerate(values)]) if values else F.lit(0)
    return SiloedRelation(keyed.select(*columns, number.alias(SILO)), tuple(columns), max(1, len(values)))


def by_time(df: DataFrame, column: str, unit: str, columns: Sequence[str]) -> SiloedRelation:
    return by_value(df, F.date_trunc(unit, F.col(column)), columns)
