"""Discovery over silos: union FDs, congenial FDs, and the first pruned by the second."""

from __future__ import annotations

import secrets
import time
from collections.abc import Callable, Iterable, Sequence
from dataclasses import dataclass, field
from functools import reduce

from pyspark.sql import DataFrame
from pyspark.sql import functions as F

from silofd.functions.attrs import FD, bits, expand, fd_frame, minimal
from silofd.operators.groups import Group
from silofd.operators.mixing import ParallelChains, SumChain, ValueChain
from silofd.operators.overlap import contribution, overlap_linear
from silofd.operators.partitions import SMALL_ROWS, Histogram, fill, histograms, keyed, level_presence, local_counts, local_rows, values_of
from silofd.sources.silos import SILO, SiloedRelation

from .lattice import Lattice, search
from .ledger import Ledger

SMALL_COLUMNS = 6


@dataclass
class Measures:
    """Per attribute set: classes of each silo, and the histogram of silo bitmaps; filled level by level and kept."""

    relation: SiloedRelation
    rows: dict[int, int] = field(default_factory=dict)
    held: dict[int, dict[int, int]] = field(default_factory=dict)
    by_key: Callable[[int, Sequence[int]], dict[int, Histogram] | None] | None = field(default=None, repr=False, compare=False)

    def need(self, masks: Iterable[int]) -> None:
        if not self.rows:
            self.rows = local_rows(self.relation)
        new = {m for m in masks if m} - self.held.keys()
        n, rows = len(self.relation.columns), sum(self.rows.values())
        if new and n <= SMALL_COLUMNS and rows <= SMALL_ROWS:
            new = range(1, 1 << n)  # a job for each level costs more than counting all sets of a small relation in one
        fill(self.held, new, self._count, rows, self._keyed(rows))
        self.held.setdefault(0, {})

    def _count(self, new: Sequence[int]) -> dict[int, Histogram]:
        return histograms(self.relation, new, level_presence, "present")

    def _keyed(self, rows: int) -> Callable[[int, Sequence[int]], dict[int, Histogram] | None] | None:
        if self.by_key is None:
            self.by_key = keyed(self.relation, rows, lambda new, measure: histograms(self.relation, new, measure, "present"))
        return self.by_key

    def local_classes(self, mask: int, silo: int) -> int:
        if mask == 0:
            return min(1, self.rows[silo])
        return sum(n for present, n in self.held[mask].items() if present >> silo & 1)

    def local_error(self, mask: int, silo: int) -> int:
        return self.rows[silo] - self.local_classes(mask, silo)

    def overlap(self, mask: int) -> int:
        if mask == 0:
            return contribution(sum(1 for n in self.rows.values() if n))
        return sum(n * contribution(present.bit_count()) for present, n in self.held[mask].items())

    def values(self, mask: int) -> int:
        """Values that all silos send for this set."""
        return sum(self.local_classes(mask, i) for i in range(self.relation.m))

    def error(self, mask: int) -> int:
        return sum(self.local_error(mask, i) for i in range(self.relation.m)) + self.overlap(mask)

    def breakdown(self, f: FD) -> dict[str, int | bool]:
        """Local error drop, overlaps of both sides, verdict."""
        both = f.lhs | 1 << f.rhs
        drop = sum(self.local_error(f.lhs, i) - self.local_error(both, i) for i in range(self.relation.m))
        return {"local_drop": drop, "overlap_lhs": self.overlap(f.lhs), "overlap_both": self.overlap(both), "valid": drop + self.overlap(f.lhs) - self.overlap(both) == 0}

    def union_valid(self, f: FD) -> bool:
        return bool(self.breakdown(f)["valid"])

    def local_valid(self, f: FD, silo: int) -> bool:
        return self.local_classes(f.lhs, silo) == self.local_classes(f.lhs | 1 << f.rhs, silo)

    @staticmethod
    def of(edges: Iterable[FD]) -> set[int]:
        return {m for f in edges for m in (f.lhs, f.lhs | 1 << f.rhs)}


@dataclass
class LocalMeasures(Measures):
    """What the parties know for themselves: class counts of each silo, worked out apart. No overlap can be had from them."""

    def _count(self, new: Sequence[int]) -> dict[int, Histogram]:
        return histograms(self.relation, new, local_counts, SILO)

    def _keyed(self, rows: int) -> None:
        return None  # it pools the silos' values

    def local_classes(self, mask: int, silo: int) -> int:
        return min(1, self.rows[silo]) if mask == 0 else self.held[mask].get(silo, 0)

    def overlap(self, mask: int) -> int:
        if mask:
            raise ValueError("an overlap takes the values of several silos")
        return super().overlap(0)


@dataclass
class Result:
    fds: set[FD]
    tested: int
    ledger: Ledger
    columns: tuple[str, ...]
    measures: Measures

    def frame(self) -> DataFrame:
        return fd_frame(self.measures.relation.spark, self.fds, self.columns).select("lhs", "rhs")


def local_fds(relation: SiloedRelation, lattice: Lattice | None = None, measures: Measures | None = None) -> dict[int, set[FD]]:
    """Every party's own minimal FDs, all silos in one walk; each silo prunes by its own findings."""
    lattice, measures = lattice or Lattice(len(relation.columns)), measures or LocalMeasures(relation)
    found: dict[int, set[FD]] = {i: set() for i in range(relation.m)}
    for size in lattice.levels():
        edges = {i: lattice.edges(size, found[i]) for i in found}
        measures.need(Measures.of(f for e in edges.values() for f in e))
        for i, e in edges.items():
            found[i] |= {f for f in e if measures.local_valid(f, i)}
    return found


def discover_local(df: DataFrame, columns: Sequence[str], lattice: Lattice | None = None) -> set[FD]:
    """Minimal FDs of one table: the centralised baseline."""
    relation = SiloedRelation(df.select(*columns, F.lit(0).alias(SILO)), tuple(columns), 1)
    return local_fds(relation, lattice)[0]


def infer_vote(f: FD, own: Iterable[FD]) -> int:
    """1 iff one of a party's minimal FDs generalises the candidate."""
    return int(any(f.specialises(g) for g in own))


@dataclass
class SecureUnion:
    """Validates edges with overlaps counted on tokens and verdicts from the sum chain. Memo: a set passes the chain once."""

    relation: SiloedRelation
    measures: Measures
    ledger: Ledger
    workers: int = 3
    group: Group = field(default_factory=lambda: Group.profile("toy256"))
    count_at: str = "moderator"
    overlaps: dict[int, int] = field(default_factory=dict)
    chains: Sequence[int] | None = None
    partitions: int | None = None

    def __post_init__(self) -> None:
        run = secrets.token_hex(8)
        if self.chains:
            several = ParallelChains(self.chains, self.group, assign="by_hash", partitions=self.partitions).start(run)
            self.values = several
            self.workers = len(several.chains[0].workers)
        else:
            self.values = ValueChain(self.group, self.workers, partitions=self.partitions).start(run)
        self.sums = SumChain(self.group, self.workers, name="sum", partitions=self.partitions).start(run)
        self.ledger.width = self.group.width

    def _overlaps(self, masks: Iterable[int]) -> None:
        if new := sorted({m for m in masks if m} - self.overlaps.keys()):
            self.overlaps.update(dict.fromkeys(new, 0))
            n = sum(self.measures.values(m) for m in new)
            values = values_of(self.relation, new)
            tokens = self.values.run_values(values) if self.chains else self.values.run_values(values, n)
            for r in overlap_linear(tokens, self.relation.m).collect():
                self.overlaps[r["mask"]] = r["overlap"]
            self.ledger.value_chain(n, self.workers, self.count_at)
            if not self.chains:
                last = self.count_at == "moderator"  # else the tokens of the last worker go nowhere
                self.ledger.measured_bytes += sum(b for step, _, b in self.values.measured() if last or step != f"worker {self.workers}")
                self.values.watched.clear()
        self.overlaps.setdefault(0, self.measures.overlap(0) if self.measures.rows else 0)

    def valid(self, edges: Sequence[FD]) -> list[FD]:
        """All edges of a level in one pass: each party's error drop and the moderator's overlap difference must add up to zero."""
        masks = Measures.of(edges)
        self.measures.need(masks)
        self._overlaps(masks)
        inputs = []
        for k, f in enumerate(edges):
            both = f.lhs | 1 << f.rhs
            drops = [(f"party {i}", self.measures.local_error(f.lhs, i) - self.measures.local_error(both, i)) for i in range(self.relation.m)]
            inputs.append((k, [*drops, ("moderator", self.overlaps[f.lhs] - self.overlaps[both])]))
        self.ledger.sum_chain(len(edges), self.relation.m + 1, self.workers)
        return [edges[k] for k in sorted(self.sums.zeros(self.relation.spark, inputs))]


def discover_union(relation: SiloedRelation, mode: str = "plain", guide: Iterable[FD] | None = None, rule: str = "subset", lattice: Lattice | None = None, order: str = "level", workers: int = 3, group: Group | None = None, measures: Measures | None = None, count_at: str = "moderator", chains: Sequence[int] | None = None, partitions: int | None = None) -> Result:
    """Minimal FDs of the union of the silos. ``plain`` sends values as they are, ``secure`` through the chains;
    both count the same overlaps. With ``guide`` (congenial FDs) only edges that one of them generalises are validated.
    ``chains`` gives the lengths of parallel chains, ``partitions`` the tasks of a hop."""
    began = time.perf_counter()
    lattice = lattice or Lattice(len(relation.columns))
    measures = measures or (LocalMeasures if mode == "secure" else Measures)(relation)
    ledger = Ledger(f"union-{mode}")
    if mode == "secure":
        judge = SecureUnion(relation, measures, ledger, workers, group or Group.profile("toy256"), count_at, chains=chains, partitions=partitions)
        found, tested = search(lattice, judge.valid, order, guide, rule)
    elif mode == "plain":
        sent: set[int] = set()

        def valid(edges: Sequence[FD]) -> list[FD]:
            masks = Measures.of(edges)
            measures.need(masks)
            for m in masks - sent:
                # a plain value is its 8-byte hash or a short text: counted at 8 bytes per attribute
                n = measures.values(m)
                ledger.n_values += n
                ledger.sent_bytes(f"set {m}", "party", "moderator", 8 * n * m.bit_count())
            sent.update(masks)
            ledger.n_edges += len(edges)
            ledger.sent_bytes("errors", "party", "moderator", 8 * relation.m * len(edges))
            return [f for f in edges if measures.union_valid(f)]

        found, tested = search(lattice, valid, order, guide, rule)
    else:
        raise ValueError("mode is plain or secure")
    ledger.seconds = time.perf_counter() - began
    return Result(minimal(found), tested, ledger, relation.columns, measures)


def discover_congenial(relation: SiloedRelation, mode: str = "plain", vote: str = "infer", lattice: Lattice | None = None, order: str = "level", workers: int = 3, group: Group | None = None, measures: Measures | None = None) -> Result:
    """Minimal FDs valid in every silo. Each party votes by inference from its own FDs (or, dearer, by checking
    its rows); the sum chain tells whether the votes add up to the number of parties."""
    began = time.perf_counter()
    lattice, measures = lattice or Lattice(len(relation.columns)), measures or LocalMeasures(relation)
    group = group or Group.profile("toy256")
    ledger = Ledger(f"congenial-{mode}", group.width)
    own = local_fds(relation, lattice, measures) if vote == "infer" else None
    if vote not in ("infer", "direct") or mode not in ("plain", "secure"):
        raise ValueError("vote is infer or direct, mode plain or secure")
    sums = SumChain(group, workers, name="votes").start(secrets.token_hex(8)) if mode == "secure" else None

    def votes(f: FD) -> list[int]:
        if own is not None:
            return [infer_vote(f, own[i]) for i in range(relation.m)]
        return [int(measures.local_valid(f, i)) for i in range(relation.m)]

    def valid(edges: Sequence[FD]) -> list[FD]:
        if own is None:
            measures.need(Measures.of(edges))
        cast = [votes(f) for f in edges]
        if sums is None:
            ledger.n_edges += len(edges)
            ledger.sent_bytes("votes", "party", "moderator", relation.m * len(edges))
            return [f for f, v in zip(edges, cast, strict=True) if sum(v) == relation.m]
        inputs = [(k, [*((f"party {i}", v) for i, v in enumerate(vs)), ("moderator", -relation.m)]) for k, vs in enumerate(cast)]
        ledger.sum_chain(len(edges), relation.m + 1, workers)
        return [edges[k] for k in sorted(sums.zeros(relation.spark, inputs))]

    found, tested = search(lattice, valid, order)
    ledger.seconds = time.perf_counter() - began
    return Result(minimal(found), tested, ledger, relation.columns, measures)


def congenial_from_local(own: dict[int, set[FD]], n_columns: int) -> set[FD]:
    """The same set in closed form: for each right side, minimal unions of one left side per silo."""
    out: set[FD] = set()
    for b in range(n_columns):
        sides = [{f.lhs for f in fds if f.rhs == b} for fds in own.values()]
        joined = reduce(lambda acc, s: {f.lhs for f in minimal(FD(b, x | y) for x in acc for y in s)}, sides)
        out |= {FD(b, a) for a in joined}
    return minimal(out)


def discover_guided(relation: SiloedRelation, mode: str = "plain", rule: str = "subset", **kw) -> tuple[Result, Result]:
    """(union result, congenial result): votes first, then only the edges they leave. Discloses the congenial set too."""
    measures = LocalMeasures(relation) if mode == "secure" else Measures(relation)
    congenial = discover_congenial(relation, mode, measures=measures, **kw)
    return discover_union(relation, mode, guide=congenial.fds, rule=rule, measures=measures, **kw), congenial


def party_report(silo: int, own: set[FD], union: set[FD], congenial: set[FD], columns: Sequence[str], relation: SiloedRelation) -> DataFrame:
    """lhs, rhs, kind: what one party knows afterwards. Its own FDs fail elsewhere, hold in every silo only, or hold on the union."""
    n = len(columns)
    whole, each = expand(union, n), expand(congenial, n)
    kinds = [(f, "union" if f in whole else "congenial only" if f in each else "fails elsewhere") for f in sorted(own)]
    rows = [(fd.lhs, fd.rhs, kind) for fd, kind in kinds]
    named = [(",".join(columns[i] for i in bits(a)), columns[b], kind) for a, b, kind in rows]
    return relation.spark.createDataFrame(named, "lhs string, rhs string, kind string")
