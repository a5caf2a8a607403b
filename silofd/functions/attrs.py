"""Attribute sets as bit masks and functional dependencies over them."""

from __future__ import annotations

from collections.abc import Iterable, Sequence
from dataclasses import dataclass

from pyspark.sql import DataFrame, SparkSession
from pyspark.sql import functions as F


def mask_of(names: Iterable[str], columns: Sequence[str]) -> int:
    return sum(1 << columns.index(n) for n in set(names))


def names_of(mask: int, columns: Sequence[str]) -> list[str]:
    return [c for i, c in enumerate(columns) if mask >> i & 1]


def bits(mask: int) -> list[int]:
    return [i for i in range(mask.bit_length()) if mask >> i & 1]


@dataclass(frozen=True, order=True)
class FD:
    """lhs (mask) determines rhs (bit number)."""

    rhs: int
    lhs: int

    @property
    def is_trivial(self) -> bool:
        return bool(self.lhs >> self.rhs & 1)

    def specialises(self, other: FD) -> bool:
        """Same right side and a left side that holds the other's; reflexive."""
        return self.rhs == other.rhs and other.lhs & self.lhs == other.lhs

    def strictly_specialises(self, other: FD) -> bool:
        return self != other and self.specialises(other)

    def text(self, columns: Sequence[str]) -> str:
        return f"{','.join(names_of(self.lhs, columns))} -> {columns[self.rhs]}"


def minimal(fds: Iterable[FD]) -> set[FD]:
    """The non-trivial members that no other one generalises."""
    by_rhs: dict[int, list[int]] = {}
    for f in sorted({f for f in fds if not f.is_trivial}, key=lambda f: f.lhs.bit_count()):
        kept = by_rhs.setdefault(f.rhs, [])
        if not any(k & f.lhs == k for k in kept):
            kept.append(f.lhs)
    return {FD(b, a) for b, kept in by_rhs.items() for a in kept}


def closure(mask: int, fds: Iterable[FD]) -> int:
    """All attributes that the set determines."""
    fds, before = list(fds), -1
    while before != mask:
        before = mask
        for f in fds:
            if f.lhs & mask == f.lhs:
                mask |= 1 << f.rhs
    return mask


def implies(fds: Iterable[FD], f: FD) -> bool:
    return bool(closure(f.lhs, fds) >> f.rhs & 1)


def expand(fds: Iterable[FD], n_columns: int) -> set[FD]:
    """Every valid non-trivial FD with a non-empty left side that specialises one of the given minimal ones."""
    fds = list(fds)
    return {FD(b, a) for a in range(1, 1 << n_columns) for b in range(n_columns) if not a >> b & 1 and any(f.rhs == b and f.lhs & a == f.lhs for f in fds)}


def fd_frame(spark: SparkSession, fds: Iterable[FD], columns: Sequence[str]) -> DataFrame:
    """lhs (comma-joined names), rhs, lhs_mask."""
    rows = [(",".join(names_of(f.lhs, columns)), columns[f.rhs], f.lhs) for f in sorted(fds)]
    return spark.createDataFrame(rows, "lhs string, rhs string, lhs_mask long")


def minimal_frame(fds: DataFrame) -> DataFrame:
    """``minimal`` on a frame with lhs_mask and rhs: an anti join on mask containment."""
    f, g = fds.alias("f"), fds.select("lhs_mask", "rhs").alias("g")
    smaller = (F.col("f.rhs") == F.col("g.rhs")) & (F.col("g.lhs_mask").bitwiseAND(F.col("f.lhs_mask")) == F.col("g.lhs_mask")) & (F.col("f.lhs_mask") != F.col("g.lhs_mask"))
    return f.join(g, smaller, "left_anti")
