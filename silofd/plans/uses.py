"""What users do with dependencies: normal-form splits, shorter grouping keys, column profiles."""

from __future__ import annotations

from collections.abc import Iterable, Sequence

from pyspark.sql import DataFrame
from pyspark.sql import functions as F

from silofd.functions.attrs import FD, closure, mask_of, names_of


def bcnf_violations(fds: Iterable[FD], n_columns: int) -> list[FD]:
    """FDs whose left side is no key."""
    fds, whole = list(fds), (1 << n_columns) - 1
    return sorted(f for f in fds if not f.is_trivial and closure(f.lhs, fds) != whole)


def decompose(fds: Iterable[FD], n_columns: int) -> list[int]:
    """Masks of a lossless split into fragments whose given FDs have key left sides."""
    fds = list(fds)

    def split(mask: int) -> list[int]:
        for f in sorted(fds, key=lambda f: (f.lhs.bit_count(), f)):
            if f.lhs & mask == f.lhs:
                reach = closure(f.lhs, fds) & mask
                if reach != mask and reach != f.lhs:
                    return [*split(reach), *split(mask & ~reach | f.lhs)]
        return [mask]

    parts = split((1 << n_columns) - 1)
    return sorted({p for p in parts if not any(p != o and p & o == p for o in parts)})


def fragments(df: DataFrame, masks: Sequence[int], columns: Sequence[str]) -> list[DataFrame]:
    return [df.select(*names_of(m, columns)).distinct() for m in masks]


def rejoin(parts: Sequence[DataFrame], columns: Sequence[str]) -> DataFrame:
    """Natural join of fragments, each next one sharing columns with what is joined so far."""
    rest, out = list(parts[1:]), parts[0]
    while rest:
        nxt = max(rest, key=lambda p: len(set(p.columns) & set(out.columns)))
        rest.remove(nxt)
        shared = [c for c in nxt.columns if c in out.columns]
        right = nxt.select(*[F.col(c).alias(f"_r_{c}" if c in shared else c) for c in nxt.columns])
        same = F.lit(True)
        for c in shared:
            same = same & out[c].eqNullSafe(right[f"_r_{c}"])
        out = out.join(right, same).drop(*[f"_r_{c}" for c in shared])
    return out.select(*columns)


def reduce_grouping(columns: Sequence[str], keys: Sequence[str], fds: Iterable[FD]) -> list[str]:
    """Grouping keys left when those that the others determine go."""
    fds, kept = list(fds), list(keys)
    for k in list(keys):
        rest = [c for c in kept if c != k]
        if rest and closure(mask_of(rest, columns), fds) >> list(columns).index(k) & 1:
            kept = rest
    return kept


def grouped(df: DataFrame, columns: Sequence[str], keys: Sequence[str], fds: Iterable[FD], *aggs) -> DataFrame:
    """groupBy(keys) computed over the reduced keys; determined keys come back by any_value."""
    kept = reduce_grouping(columns, keys, fds)
    rest = [k for k in keys if k not in kept]
    return df.groupBy(*kept).agg(*[F.any_value(k).alias(k) for k in rest], *aggs).select(*keys, *[c for c in df.groupBy(*kept).agg(*aggs).columns if c not in kept])


def profile(df: DataFrame) -> DataFrame:
    """column, n_rows, n_null, n_distinct, is_key: one aggregation."""
    aggs = [F.count(F.lit(1)).alias("n_rows")]
    for c in df.columns:
        aggs += [F.count_if(F.col(c).isNull()).alias(f"{c}|null"), F.count_distinct(F.struct(c)).alias(f"{c}|distinct")]
    one = df.agg(*aggs)
    rows = F.array(*[F.struct(F.lit(c).alias("column"), F.col("n_rows"), F.col(f"`{c}|null`").alias("n_null"), F.col(f"`{c}|distinct`").alias("n_distinct"), (F.col(f"`{c}|distinct`") == F.col("n_rows")).alias("is_key")) for c in df.columns])
    return one.select(F.explode(rows).alias("r")).select("r.*")
