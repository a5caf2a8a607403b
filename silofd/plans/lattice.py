"""The attribute lattice, walked level by level or depth first, with pruning by known FDs."""

from __future__ import annotations

from collections.abc import Callable, Iterable, Iterator, Sequence
from dataclasses import dataclass
from itertools import combinations

from pyspark.sql import DataFrame, SparkSession

from silofd.functions.attrs import FD, names_of


@dataclass(frozen=True)
class Lattice:
    n: int
    max_lhs: int | None = None
    rhs: tuple[int, ...] | None = None
    allow_empty_lhs: bool = False

    def top(self) -> int:
        return min(self.max_lhs if self.max_lhs is not None else self.n - 1, self.n - 1)

    def sets(self, size: int) -> list[int]:
        return [sum(1 << i for i in c) for c in combinations(range(self.n), size)]

    def levels(self) -> range:
        return range(0 if self.allow_empty_lhs else 1, self.top() + 1)

    def edges(self, size: int, known: Iterable[FD] = (), guide: Iterable[FD] | None = None, rule: str = "subset") -> list[FD]:
        """Candidates of a level that no known FD generalises. With a guide, only those that one of its FDs generalises
        (``subset``) or, as the weaker variant, whose left side meets one (``touch``)."""
        by_rhs: dict[int, list[int]] = {}
        for f in known:
            by_rhs.setdefault(f.rhs, []).append(f.lhs)
        guides: dict[int, list[int]] | None = None
        if guide is not None:
            guides = {}
            for f in guide:
                guides.setdefault(f.rhs, []).append(f.lhs)
        out = []
        for a in self.sets(size):
            for b in self.rhs if self.rhs is not None else range(self.n):
                if a >> b & 1 or any(k & a == k for k in by_rhs.get(b, ())):
                    continue
                if guides is not None and not any(g & a == g if rule == "subset" else g & a for g in guides.get(b, ())):
                    continue
                out.append(FD(b, a))
        return out

    def all_edges(self) -> list[FD]:
        return [f for size in self.levels() for f in self.edges(size)]


def search(lattice: Lattice, valid: Callable[[Sequence[FD]], Iterable[FD]], order: str = "level", guide: Iterable[FD] | None = None, rule: str = "subset") -> tuple[set[FD], int]:
    """(minimal valid FDs, tested edges). ``valid`` tells which of some edges hold. ``depth`` walks each right side's
    left sides depth first; both orders give one result, with different numbers of tested edges."""
    guide = None if guide is None else list(guide)
    found: set[FD] = set()
    tested = 0
    if order == "level":
        for size in lattice.levels():
            edges = lattice.edges(size, found, guide, rule)
            tested += len(edges)
            if edges:
                found |= set(valid(edges))
        return found, tested
    if order != "depth":
        raise ValueError("order is level or depth")
    from silofd.functions.attrs import minimal

    allowed = {f for size in lattice.levels() for f in lattice.edges(size, (), guide, rule)}

    def walk(a: int, start: int, b: int) -> Iterator[FD]:
        nonlocal tested
        f = FD(b, a)
        if f in allowed and not any(f.specialises(g) for g in found):
            tested += 1
            if set(valid([f])):
                found.add(f)
                yield f
                return
        if a.bit_count() < lattice.top():
            for i in range(start, lattice.n):
                if i != b:
                    yield from walk(a | 1 << i, i + 1, b)

    for b in lattice.rhs if lattice.rhs is not None else range(lattice.n):
        for _ in walk(0, 0, b):
            pass
    return minimal(found), tested


def edge_frame(spark: SparkSession, lattice: Lattice, columns: Sequence[str]) -> DataFrame:
    """lhs, rhs of every candidate."""
    return spark.createDataFrame([(",".join(names_of(f.lhs, columns)), columns[f.rhs]) for f in lattice.all_edges()], "lhs string, rhs string")
