"""What the proposed methods are compared with."""

from __future__ import annotations

import time
import uuid
from collections.abc import Sequence

from pyspark.sql import DataFrame
from pyspark.sql import functions as F

from silofd.functions.attrs import FD, bits, expand, minimal
from silofd.operators.overlap import intersections, overlap_naive
from silofd.operators.partitions import local_rows
from silofd.sources.silos import SILO, SiloedRelation

from .discover import LocalMeasures, Measures, Result, discover_local, infer_vote, local_fds
from .lattice import Lattice, search
from .ledger import Ledger

SYMMETRIC_BYTES = 32


def by_intersections(relation: SiloedRelation, lattice: Lattice | None = None) -> Result:
    """Multi-party set intersection in place of the chains: every intersection of every attribute set is computed, and its
    values are seen. Costs are counted with keyed-hash tokens of SYMMETRIC_BYTES."""
    began = time.perf_counter()
    lattice, measures = lattice or Lattice(len(relation.columns)), LocalMeasures(relation)
    ledger, known = Ledger("set-intersection", SYMMETRIC_BYTES), {}

    def valid(edges: Sequence[FD]) -> list[FD]:
        masks = Measures.of(edges)
        measures.need(masks)
        if new := sorted(masks - known.keys()):
            known.update({r["mask"]: r["overlap"] for r in overlap_naive(relation, new).collect()})
            for m in new:
                # each intersection of k parties moves the sets of its members
                ledger.n_values += measures.values(m)
                ledger.sent(f"set {m}", "party", "party", sum(measures.local_classes(m, i) for i in range(relation.m)) * (2 ** (relation.m - 1) - 1))
        ledger.n_edges += len(edges)
        out = []
        for f in edges:
            both = f.lhs | 1 << f.rhs
            drop = sum(measures.local_error(f.lhs, i) - measures.local_error(both, i) for i in range(relation.m))
            if drop + known[f.lhs] - known[both] == 0:
                out.append(f)
        return out

    found, tested = search(lattice, valid)
    ledger.seconds = time.perf_counter() - began
    return Result(minimal(found), tested, ledger, relation.columns, measures)


def congenial_by_intersections(relation: SiloedRelation, lattice: Lattice | None = None) -> Result:
    """Congenial variant: for each edge the parties intersect their votes, every two or more of them, and see the outcomes."""
    began = time.perf_counter()
    lattice, measures = lattice or Lattice(len(relation.columns)), LocalMeasures(relation)
    ledger = Ledger("vote-intersection", SYMMETRIC_BYTES)
    own = local_fds(relation, lattice, measures)

    def valid(edges: Sequence[FD]) -> list[FD]:
        ledger.n_edges += len(edges)
        ledger.sent("votes", "party", "party", len(edges) * relation.m * (2 ** (relation.m - 1) - 1))
        return [f for f in edges if all(infer_vote(f, own[i]) for i in range(relation.m))]

    found, tested = search(lattice, valid)
    ledger.seconds = time.perf_counter() - began
    return Result(minimal(found), tested, ledger, relation.columns, measures)


def by_sql_counts(relation: SiloedRelation, lattice: Lattice | None = None, pad: bool = False) -> Result:
    """Secure-SQL style: two distinct counts per edge over the union view. ``pad`` adds what an oblivious engine moves: each
    silo's input filled up with flagged dummy rows to the size of all."""
    began = time.perf_counter()
    lattice = lattice or Lattice(len(relation.columns))
    spark, ledger, measures = relation.spark, Ledger("secure-sql"), LocalMeasures(relation)
    rows = measures.rows = local_rows(relation)
    total = sum(rows.values())
    frame = relation.df.select(SILO, *relation.columns, F.lit(True).alias("_real"))
    if pad:
        kinds = {f.name: f.dataType for f in relation.df.schema.fields}
        for i, n in rows.items():
            dummies = spark.range(total - n).select(F.lit(i).cast(kinds[SILO]).alias(SILO), *(F.lit(None).cast(kinds[c]).alias(c) for c in relation.columns), F.lit(False).alias("_real"))
            frame = frame.unionByName(dummies)
    view = f"silofd_union_{uuid.uuid4().hex}"
    frame.createOrReplaceTempView(view)
    moved = total * (relation.m if pad else 1)

    def valid(edges: Sequence[FD]) -> list[FD]:
        out = []
        for f in edges:
            left = ", ".join(f"`{relation.columns[i]}`" for i in bits(f.lhs))
            row = spark.sql(f"SELECT COUNT(DISTINCT struct({left})) AS a, COUNT(DISTINCT struct({left}, `{relation.columns[f.rhs]}`)) AS b FROM {view} WHERE _real").first()
            ledger.n_edges += 1
            ledger.n_values += moved
            ledger.sent_bytes("inputs", "party", "engine", 8 * (f.lhs.bit_count() + 1) * moved)
            if row["a"] == row["b"]:
                out.append(f)
        return out

    try:
        found, tested = search(lattice, valid)
    finally:
        spark.catalog.dropTempView(view)
    ledger.seconds = time.perf_counter() - began
    return Result(minimal(found), tested, ledger, relation.columns, measures)


def intersected_local(relation: SiloedRelation) -> set[FD]:
    """Intersection of the FD sets found in each silo apart: all FDs (not only minimal ones) valid in every silo. Unsound for the union."""
    own, n = local_fds(relation), len(relation.columns)
    return set.intersection(*(expand(s, n) for s in own.values()))


def false_positives(relation: SiloedRelation, union: set[FD]) -> set[FD]:
    """What the unsound intersection claims beyond the FDs of the union."""
    return intersected_local(relation) - expand(union, len(relation.columns))


def soundness(claimed: set[FD], true: set[FD]) -> dict[str, float]:
    hit = len(claimed & true)
    return {"claimed": len(claimed), "true": len(true), "precision": hit / len(claimed) if claimed else 1.0, "recall": hit / len(true) if true else 1.0}


def centralised(relation: SiloedRelation) -> set[FD]:
    """Discovery on the pooled rows."""
    return discover_local(relation.df, relation.columns)


def intersection_work(relation: SiloedRelation, masks: list[int]) -> DataFrame:
    """mask, n_intersections, intersected values: the baseline's exponential part."""
    return intersections(relation, masks).groupBy("mask").agg(F.count(F.lit(1)).alias("n_intersections"), F.sum("size").alias("intersected"))
