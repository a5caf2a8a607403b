"""Cheap refutation before full passes: sampled rows and sketches.

A violation in a sample refutes an FD for good, so a sample screen never loses one. A sketch estimate does not prove
anything; it orders work, or refutes only in the approximate mode the caller asks for."""

from __future__ import annotations

from collections.abc import Sequence

from pyspark.sql import DataFrame
from pyspark.sql import functions as F

from silofd.functions.attrs import FD, bits
from silofd.operators.partitions import extremes
from silofd.sources.silos import SiloedRelation

from .discover import Measures
from .lattice import Lattice


def sampled(df: DataFrame, keys: Sequence[str], one_in: int) -> DataFrame:
    """Rows by hash of their key: the same sample every time."""
    return df.where(F.pmod(F.xxhash64(*keys), F.lit(one_in)) == 0)


def refuted_by_sample(df: DataFrame, columns: Sequence[str], edges: Sequence[FD]) -> set[FD]:
    """Edges that the given rows already break; one shuffle per left side."""
    out: set[FD] = set()
    by_lhs: dict[int, list[int]] = {}
    for f in edges:
        by_lhs.setdefault(f.lhs, []).append(f.rhs)
    for lhs, rhs in by_lhs.items():
        held = extremes(df, [columns[i] for i in bits(lhs)], [columns[b] for b in rhs]).first()
        out |= {FD(b, lhs) for b in rhs if not held[columns[b]]}
    return out


def sketched_classes(df: DataFrame, columns: Sequence[str], masks: Sequence[int], rsd: float = 0.02) -> DataFrame:
    """mask, estimate: approximate class counts of many sets in one pass; sketches merge across tasks and silos."""
    aggs = [F.approx_count_distinct(F.xxhash64(*[columns[i] for i in bits(m)]), rsd).alias(f"m{m}") for m in masks]
    one = df.agg(*aggs)
    return one.select(F.explode(F.array(*[F.struct(F.lit(m).cast("long").alias("mask"), F.col(f"m{m}").alias("estimate")) for m in masks])).alias("r")).select("r.*")


def sketch_order(estimates: dict[int, int], edges: Sequence[FD], rsd: float = 0.02) -> list[tuple[FD, bool]]:
    """(edge, likely): most promising first; ``likely`` is False where the estimates lie more than six deviations apart."""
    def ratio(f: FD) -> float:
        return estimates[f.lhs | 1 << f.rhs] / max(estimates[f.lhs], 1)

    return [(f, ratio(f) <= 1 + 6 * rsd) for f in sorted(edges, key=ratio)]


def screened_union(relation: SiloedRelation, keys: Sequence[str], one_in: int = 10, lattice: Lattice | None = None) -> tuple[set[FD], int, int]:
    """(minimal union FDs, edges refuted by the sample, edges validated in full): the same FDs as without a screen."""
    lattice, measures = lattice or Lattice(len(relation.columns)), Measures(relation)
    few = sampled(relation.df, keys, one_in)
    found: set[FD] = set()
    cut = full = 0
    for size in lattice.levels():
        edges = lattice.edges(size, found)
        if not edges:
            continue
        broken = refuted_by_sample(few, relation.columns, edges)
        rest = [f for f in edges if f not in broken]
        cut, full = cut + len(broken), full + len(rest)
        measures.need(Measures.of(rest))
        found |= {f for f in rest if measures.union_valid(f)}
    return found, cut, full
