"""Attribute partitions, partition errors, and ways to test one FD on one table."""

from __future__ import annotations

from collections.abc import Callable, Iterable, Sequence
from functools import partial
from itertools import combinations, groupby
from math import nan, prod

import numpy as np
import pyarrow as pa
from pyspark.sql import Column, DataFrame, Window
from pyspark.sql import functions as F
from pyspark.sql import types as T

from silofd.functions.attrs import FD, bits, closure, minimal
from silofd.functions.tokens import canonical
from silofd.session import shuffles_dropped
from silofd.sources.silos import SILO, SiloedRelation, compacted

SETS_PER_JOB = 16
SMALL_ROWS = 100_000
JOB_ROWS = 1 << 26  # that one job may shuffle, about
TASKS = 128  # of a job, in the estimate of what map-side combining leaves
KEYED_SHARE = 8  # a set that would shuffle this part of the rows is counted by key
KEYED_ROWS = 1 << 24  # that a round by key shuffles, about
TASK_ROWS = 1 << 18  # of a round
HOT_ROWS = 8 * TASK_ROWS  # that one task may hold
_ENCODED = (T.IntegralType, T.FractionalType, T.BooleanType, T.DateType, T.TimestampType, T.TimestampNTZType)

Histogram = dict[int, int]


def attribute_partition(df: DataFrame, attrs: Sequence[str], tid: str | None = None) -> DataFrame:
    """One row per equivalence class: its value, its size and, for inspection of small tables, its tuple ids."""
    aggs = [F.count(F.lit(1)).alias("size")]
    if tid:
        aggs.append(F.sort_array(F.collect_list(tid)).alias("tids"))
    return df.groupBy(*attrs).agg(*aggs)


def class_values(df: DataFrame, attrs: Sequence[str]) -> DataFrame:
    return df.select(*attrs).distinct()


def partition_error(df: DataFrame, attrs: Sequence[str]) -> DataFrame:
    """n_rows, n_classes, err: rows to delete until ``attrs`` is a key. The struct keeps rows with NULLs."""
    sizes = df.agg(F.count(F.lit(1)).alias("n_rows"), F.count_distinct(F.struct(*attrs)).alias("n_classes"))
    return sizes.withColumn("err", F.col("n_rows") - F.col("n_classes"))


def class_count(df: DataFrame, attrs: Sequence[str]) -> int:
    return partition_error(df, attrs).first()["n_classes"]


def is_superkey(df: DataFrame, attrs: Sequence[str]) -> bool:
    return partition_error(df, attrs).first()["err"] == 0


def _named_gid(names: Sequence[str], columns: Sequence[str], masks: Sequence[int]):
    """grouping_id of each mask over ``names`` (a bit for each column left out, the first column highest), as a lookup of the mask."""
    used = [columns.index(n) for n in names]
    gid = {sum(1 << (len(used) - 1 - k) for k, i in enumerate(used) if not m >> i & 1): m for m in masks}
    return F.element_at(F.create_map(*[x for g, m in gid.items() for x in (F.lit(g).cast("long"), F.lit(m).cast("long"))]), F.col("gid")).alias("mask")


def _own_values(relation: SiloedRelation, batch: Sequence[int]) -> tuple[DataFrame, list[str]]:
    """silo, columns, gid: each silo's distinct values of some attribute sets. Every grouping key holds the silo: no value meets another silo's."""
    cols = relation.columns
    names = [c for i, c in enumerate(cols) if any(m >> i & 1 for m in batch)]
    sets = [[SILO, *(cols[i] for i in bits(m))] for m in batch]
    return relation.df.select(SILO, *names).groupingSets(sets, SILO, *names).agg(F.grouping_id().alias("gid")), names


def local_counts(relation: SiloedRelation, masks: Sequence[int], per_job: int = SETS_PER_JOB) -> DataFrame:
    """silo, mask, n: each silo's own class counts, worked out apart from all other silos."""
    out = None
    for at in range(0, len(masks), per_job):
        batch = list(masks[at : at + per_job])
        values, names = _own_values(relation, batch)
        named = values.groupBy(SILO, "gid").agg(F.count(F.lit(1)).alias("n")).select(SILO, _named_gid(names, relation.columns, batch), "n")
        out = named if out is None else out.unionByName(named)
    return out


def values_of(relation: SiloedRelation, masks: Sequence[int]) -> DataFrame:
    """silo, mask, value: each silo's distinct canonical values of each set, in one aggregation for up to SETS_PER_JOB sets."""
    out = None
    for at in range(0, len(masks), SETS_PER_JOB):
        batch = list(masks[at : at + SETS_PER_JOB])
        values, names = _own_values(relation, batch)
        kept = [F.getbit("gid", F.lit(len(names) - 1 - k)) == 0 for k in range(len(names))]
        named = values.select(SILO, _named_gid(names, relation.columns, batch), canonical(relation.df, names, kept).alias("value"))
        out = named if out is None else out.unionByName(named)
    return out


def level_presence(relation: SiloedRelation, masks: Sequence[int], per_job: int = SETS_PER_JOB) -> DataFrame:
    """mask, present, n: how many values of each attribute set occur in exactly the silos of the bitmap ``present``.

    This histogram is all that local class counts, the union's class count, every intersection and the occurrence
    counts need; it pools the silos' values, so it belongs to the plain modes alone. One grouping-sets aggregation combines
    map-side, so one row per value and task is shuffled."""
    cols = relation.columns
    rows, of = _pooled(relation)
    here = F.bit_or("_of").alias("present")
    out = None
    for at in range(0, len(masks), per_job):
        batch = list(masks[at : at + per_job])
        names = [c for i, c in enumerate(cols) if any(m >> i & 1 for m in batch)]
        values = rows.select(of.alias("_of"), *names).groupingSets([[cols[i] for i in bits(m)] for m in batch], *names).agg(here, F.grouping_id().alias("gid"))
        found = values.groupBy("gid", "present").agg(F.count(F.lit(1)).alias("n"))
        named = found.select(_named_gid(names, cols, batch), "present", "n")
        out = named if out is None else out.unionByName(named)
    return out


def _pooled(relation: SiloedRelation) -> tuple[DataFrame, Column]:
    """The rows that count, each with the bitmap of its silos."""
    if relation.held is None:
        return relation.df, F.call_function("shiftleft", F.lit(1).cast("long"), F.col(SILO))
    return relation.held, F.col("_held")


def _grouped(df: DataFrame, column: str) -> Column:
    """The column with one NaN and one zero, as grouping has it, and long texts as digests."""
    kind = df.schema[column].dataType
    if not isinstance(kind, (T.FloatType, T.DoubleType)):
        return compacted(df, column)
    c = F.col(f"`{column}`")
    return F.when(F.isnan(c), F.lit(nan)).when(c == 0, F.lit(0.0)).otherwise(c).cast(kind).alias(column)


def set_presence(codes: dict[int, np.ndarray], of: np.ndarray, bitmaps: np.ndarray, mask: int) -> tuple[np.ndarray, np.ndarray]:
    """Silo bitmaps of the classes of a set and how many classes have each. ``codes`` numbers the values of each attribute from 0, ``of``
    is each row's place in ``bitmaps``."""
    key, size = np.zeros(len(of), np.int64), 1
    for column in (*(codes[i] for i in bits(mask)), of):
        n = int(column.max()) + 1
        if size * n >= 1 << 62:
            found, key = np.unique(key, return_inverse=True)
            size = len(found)
        key, size = key * n + column, size * n
    key.sort()
    key = key[np.r_[True, key[1:] != key[:-1]]]
    value, held = np.divmod(key, int(of.max()) + 1)
    present = np.bitwise_or.reduceat(bitmaps[held], np.flatnonzero(np.r_[True, value[1:] != value[:-1]]))
    return np.unique(present, return_counts=True)


def keyed_presence(relation: SiloedRelation, masks: Sequence[int], per_job: int = SETS_PER_JOB, *, pivot: int, tasks: int, part: tuple[int, int] = (0, 1)) -> DataFrame:
    """``level_presence`` of sets that all hold the attribute ``pivot``, from one shuffle of the rows by its value: a class never leaves its
    task, which counts all sets. ``part`` (k, of n) takes the values of one of n parts; counts of the parts add up."""
    rows, of = _pooled(relation)
    used = sorted({i for m in masks for i in bits(m)})
    names, key = [relation.columns[i] for i in used], F.col(f"`{relation.columns[pivot]}`")
    rows = rows.select(of.alias("_of"), *(_grouped(rows, c) for c in names))
    if part[1] > 1:
        rows = rows.where(F.pmod(F.xxhash64(key), F.lit(part[1])) == part[0])
    sets, schema = list(masks), pa.schema([("mask", pa.int64()), ("present", pa.int64()), ("n", pa.int64())])

    def encoded(column: pa.ChunkedArray) -> pa.DictionaryArray:
        whole = column.combine_chunks()
        return (whole.combine_chunks() if isinstance(whole, pa.ChunkedArray) else whole).dictionary_encode(null_encoding="encode")

    def run(batches):
        held = [b for b in batches if b.num_rows]
        if not held:
            return
        table = pa.Table.from_batches(held)
        silos, codes = encoded(table.column(0)), {i: encoded(table.column(k + 1)).indices.to_numpy().astype(np.int64) for k, i in enumerate(used)}
        at, bitmaps = silos.indices.to_numpy().astype(np.int64), silos.dictionary.to_numpy()
        del table, held
        for m in sets:
            present, n = set_presence(codes, at, bitmaps, m)
            yield pa.RecordBatch.from_arrays([pa.array(np.full(len(n), m, np.int64)), pa.array(present), pa.array(n)], schema=schema)

    found = rows.repartition(tasks, key).mapInArrow(run, "mask long, present long, n long")
    return found.groupBy("mask", "present").agg(F.sum("n").alias("n"))


def spread(relation: SiloedRelation, pivot: int, tasks: int, parts: int) -> bool:
    """Whether tasks can be dealt out by this attribute: all types are ones that they number, and no task gets too many rows."""
    df, _ = _pooled(relation)
    if any(not isinstance(df.schema[c].dataType, _ENCODED) and df.schema[c].dataType != T.StringType() for c in relation.columns):
        return False
    key = _grouped(df, relation.columns[pivot])
    dealt = df.groupBy(F.pmod(F.xxhash64(key), F.lit(parts)).alias("_part"), F.pmod(F.hash(key), F.lit(tasks)).alias("_task"))
    with shuffles_dropped(relation.spark):
        return (dealt.agg(F.count(F.lit(1)).alias("n")).agg(F.max("n")).first()[0] or 0) <= HOT_ROWS


def keyed(relation: SiloedRelation, rows: int, count: Callable[[Sequence[int], Callable[..., DataFrame]], dict[int, Histogram]]) -> Callable[[int, Sequence[int]], dict[int, Histogram] | None]:
    """What counts sets by the value of one of their attributes for ``fill``, round by round; None where it cannot be dealt out."""
    even: dict[int, bool] = {}
    rounds = max(1, -(-rows // KEYED_ROWS))
    tasks = max(-(-rows // rounds // TASK_ROWS), relation.spark.sparkContext.defaultParallelism)

    def run(pivot: int, masks: Sequence[int]) -> dict[int, Histogram] | None:
        if pivot not in even:
            even[pivot] = spread(relation, pivot, tasks, rounds)
        if not even[pivot]:
            return None
        out: dict[int, Histogram] = {m: {} for m in masks}
        for k in range(rounds):
            for m, found in count(masks, partial(keyed_presence, pivot=pivot, tasks=tasks, part=(k, rounds))).items():
                for present, n in found.items():
                    out[m][present] = out[m].get(present, 0) + n
        return out

    return run


def histograms(relation: SiloedRelation, masks: Sequence[int], measure: Callable[[SiloedRelation, Sequence[int], int], DataFrame], of: str) -> dict[int, Histogram]:
    """What ``level_presence`` or ``local_counts`` finds, on the driver: at most sets x silo bitmaps (silos), no data values. The
    job's shuffle files are gone when it ends."""
    out: dict[int, Histogram] = {m: {} for m in masks}
    with shuffles_dropped(relation.spark):
        for r in measure(relation, masks, 2 * SETS_PER_JOB).collect():
            out[r["mask"]][r[of]] = r["n"]
    return out


def fill(known: dict[int, Histogram], masks: Iterable[int], count: Callable[[Sequence[int]], dict[int, Histogram]], rows: int, by_key: Callable[[int, Sequence[int]], dict[int, Histogram] | None] | None = None) -> None:
    """Adds the histograms of ``masks`` to ``known``, smaller sets first. Where a set and the set with one attribute more have one
    histogram, the first determines the attribute (in the union or in every silo, as is counted); what the known sets and
    these FDs determine has the histogram of the smaller set and is not counted. Jobs follow one another, each over as many sets as
    keep what it shuffles near ``JOB_ROWS``; all sets of a small relation go in one. Sets that would shuffle about as many rows as there
    are go to ``by_key``, if given, with that of their attributes that has most values: one shuffle counts all of them."""
    new = sorted({m for m in masks if m} - known.keys(), key=lambda m: (m.bit_count(), m))
    if rows <= SMALL_ROWS:
        if new:
            known.update(count(new))
        return
    for _, group in groupby(new, int.bit_count):
        sets = [a for a in known if a]
        fds = minimal(FD(b, a) for a in sets for b in range(max(new).bit_length()) if not a >> b & 1 and known.get(a | 1 << b) == known[a])
        closed = {a: closure(a, fds) for a in sets}
        single = {a: sum(known[a].values()) for a in sets if a.bit_count() == 1}
        batch, weight, large, left = [], 0, {}, []
        for m in group:
            if (source := next((a for a in sets if a & m == a and closed[a] & m == m), None)) is not None:
                known[m] = known[source]
                continue
            new_weight = min(rows, TASKS * prod(single.get(1 << i, rows) for i in bits(m)))
            counted = [i for i in bits(m) if 1 << i in single]
            if by_key and counted and new_weight * KEYED_SHARE >= rows:
                large.setdefault(max(counted, key=lambda i: (single[1 << i], i)), []).append((m, new_weight))
            else:
                left.append((m, new_weight))
        for pivot, some in large.items():
            if (found := by_key(pivot, [m for m, _ in some])) is None:
                left += some
            else:
                known.update(found)
        for m, new_weight in left:
            if batch and (weight + new_weight > JOB_ROWS or len(batch) == 2 * SETS_PER_JOB):
                known.update(count(batch))
                batch, weight = [], 0
            batch.append(m)
            weight += new_weight
        if batch:
            known.update(count(batch))


def local_rows(relation: SiloedRelation) -> dict[int, int]:
    """Rows of each silo; their sum is the rows of the relation (row counts add up over silos)."""
    found = {r[0]: r[1] for r in relation.df.groupBy(SILO).agg(F.count(F.lit(1)).alias("n")).collect()}
    return {i: found.get(i, 0) for i in range(relation.m)}


def local_errors(relation: SiloedRelation, masks: Sequence[int]) -> DataFrame:
    """silo, mask, n_rows, n_classes, err of every silo and set, each silo for itself."""
    rows = relation.spark.createDataFrame(sorted(local_rows(relation).items()), "silo int, n_rows long")
    sets = relation.spark.createDataFrame([(m,) for m in masks], "mask long")
    every = rows.join(F.broadcast(sets), F.lit(True))  # silos x sets, both bounded
    found = every.join(local_counts(relation, masks), ["silo", "mask"], "left").withColumn("n_classes", F.coalesce("n", F.lit(0).cast("long")))
    return found.select("silo", "mask", "n_rows", "n_classes", (F.col("n_rows") - F.col("n_classes")).alias("err"))


def rows_add_up(relation: SiloedRelation, source: DataFrame) -> bool:
    """Row counts are additive over disjoint silos: their sum is the row count of the table that was split."""
    return sum(local_rows(relation).values()) == source.count()


def holds_by_pairs(df: DataFrame, lhs: Sequence[str], rhs: str) -> bool:
    """By definition, over tuple pairs: quadratic, for tests."""
    a, b = df.select(*lhs, rhs).alias("a"), df.select(*lhs, rhs).alias("b")
    same = None
    for c in lhs:
        one = F.col(f"a.{c}").eqNullSafe(F.col(f"b.{c}"))
        same = one if same is None else same & one
    return a.join(b, same).where(~F.col(f"a.{rhs}").eqNullSafe(F.col(f"b.{rhs}"))).limit(1).count() == 0


def holds_by_error(df: DataFrame, lhs: Sequence[str], rhs: str) -> bool:
    """The error of the left side equals that of both sides together."""
    left, both = F.count_distinct(F.struct(*lhs)), F.count_distinct(F.struct(*lhs, rhs))
    return df.agg((left == both).alias("ok")).first()["ok"]


def extremes(df: DataFrame, lhs: Sequence[str], rhs: Sequence[str]) -> DataFrame:
    """One boolean per right side, one shuffle for all: every class has one value, by its smallest and largest."""
    per_class = df.groupBy(*lhs).agg(F.count(F.lit(1)).alias("_n"), *[f(c).alias(f"{p}_{c}") for c in rhs for p, f in (("_lo", F.min), ("_hi", F.max), ("_c", F.count))])
    one = [(F.equal_null(F.col(f"_lo_{c}"), F.col(f"_hi_{c}")) & F.col(f"_c_{c}").isin(F.lit(0)) | F.equal_null(F.col(f"_lo_{c}"), F.col(f"_hi_{c}")) & (F.col(f"_c_{c}") == F.col("_n"))).alias(c) for c in rhs]
    return per_class.select(*one).agg(*[F.coalesce(F.bool_and(c), F.lit(True)).alias(c) for c in rhs])


def holds_by_extremes(df: DataFrame, lhs: Sequence[str], rhs: Sequence[str]) -> dict[str, bool]:
    return extremes(df, lhs, rhs).first().asDict()


def violations(df: DataFrame, lhs: Sequence[str], rhs: str) -> DataFrame:
    """Rows in classes of ``lhs`` that hold more than one value of ``rhs``."""
    bad = df.groupBy(*lhs).agg(F.count_distinct(F.struct(rhs)).alias("_k")).where("_k > 1").drop("_k")
    d, b = df.alias("d"), bad.alias("b")
    same = None
    for c in lhs:
        one = F.col(f"d.{c}").eqNullSafe(F.col(f"b.{c}"))
        same = one if same is None else same & one
    return d.join(b, same, "left_semi")


def minimal_keys(df: DataFrame, columns: Sequence[str], max_size: int | None = None) -> list[int]:
    """Masks of the minimal column sets without error, level by level."""
    relation = SiloedRelation(df.select(*columns, F.lit(0).alias(SILO)), tuple(columns), 1)
    n, keys = local_rows(relation)[0], []
    for size in range(1, (max_size or len(columns)) + 1):
        masks = [m for m in (sum(1 << i for i in c) for c in combinations(range(len(columns)), size)) if not any(k & m == k for k in keys)]
        if not masks:
            break
        counts = {r["mask"]: r["n"] for r in level_presence(relation, masks).groupBy("mask").agg(F.sum("n").alias("n")).collect()}
        keys += [m for m in masks if counts.get(m, 0) == n]
    return keys


def suggest_repairs(df: DataFrame, lhs: Sequence[str], rhs: str) -> DataFrame:
    """lhs, majority (most frequent rhs of the class, smallest on ties), n_rows, n_agree: for classes with more than one value."""
    counts = df.groupBy(*lhs, rhs).agg(F.count(F.lit(1)).alias("n"))
    best = counts.withColumn("_r", F.row_number().over(Window.partitionBy(*lhs).orderBy(F.desc("n"), F.asc(rhs)))).withColumn("_k", F.count(F.lit(1)).over(Window.partitionBy(*lhs)))
    total = best.withColumn("n_rows", F.sum("n").over(Window.partitionBy(*lhs)))
    return total.where("_r = 1 AND _k > 1").select(*lhs, F.col(rhs).alias("majority"), "n_rows", F.col("n").alias("n_agree"))


def fd_set(masks_counts: dict[int, int], n_columns: int) -> set[FD]:
    """Minimal FDs from class counts of every attribute set."""
    return minimal(FD(b, a) for a in masks_counts for b in range(n_columns) if not a >> b & 1 and masks_counts[a] == masks_counts.get(a | 1 << b))
