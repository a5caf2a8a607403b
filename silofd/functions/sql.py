"""SQL surface: macros and a table function."""

from __future__ import annotations

from collections.abc import Sequence

from pyspark.sql import Column, SparkSession
from pyspark.sql import functions as F
from pyspark.sql.functions import udtf


def overlap_of(tokens: Column) -> Column:
    """Aggregate: tokens minus distinct tokens."""
    return F.count(tokens) - F.count_distinct(tokens)


def overlap_contribution(k: Column) -> Column:
    return F.greatest(k - 1, F.lit(0))


def specialises(lhs: Column, rhs: Column, other_lhs: Column, other_rhs: Column) -> Column:
    return (rhs == other_rhs) & (other_lhs.bitwiseAND(lhs) == other_lhs)


def lhs_names(mask: Column, columns: Sequence[str]) -> Column:
    names = [F.when(F.getbit(mask, F.lit(i)) == 1, F.lit(c)) for i, c in enumerate(columns)]
    return F.array_join(F.array_compact(F.array(*names)), ",")


@udtf(returnType="lhs_mask: bigint, rhs: int")
class LatticeEdges:
    """``SELECT * FROM lattice_edges(n, max_lhs)``: candidates of an n-column lattice."""

    def eval(self, n: int, max_lhs: int):
        for a in range(1, 1 << n):
            if a.bit_count() <= max_lhs:
                for b in range(n):
                    if not a >> b & 1:
                        yield a, b


def register(spark: SparkSession) -> None:
    spark.udtf.register("lattice_edges", LatticeEdges)
    spark.sql("CREATE OR REPLACE TEMPORARY FUNCTION overlap_contribution(k BIGINT) RETURNS BIGINT RETURN greatest(k - 1, 0)")
    spark.sql("CREATE OR REPLACE TEMPORARY FUNCTION fd_specialises(a BIGINT, b INT, c BIGINT, d INT) RETURNS BOOLEAN RETURN b = d AND (a & c) = c")
