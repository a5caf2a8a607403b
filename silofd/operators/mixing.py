"""Chains of workers that decrypt, re-encrypt deterministically, re-randomise and permute.

The value chain turns every value v into v^M, with M the product of the workers' per-run secrets; equal values, and only those, give
equal tokens. The sum chain multiplies the parties' encodings g^v first and ends in g^(sum M), which is 1 iff the sum is 0.
Roles are simulated: a hop is one Arrow pass over ciphertext columns, and what passes from one role to the next is a
shuffle (``boundary='shuffle'``, one job for the whole chain) or a table written to the shared folder (``'table'``, for
long runs that should not begin again). Random exponents come from a keyed hash of the input, so a
retried task repeats its bytes. Rows leave a hop ordered by their first component, which is fresh randomness: a permutation that
tells nothing. A hop has as many tasks as its rows are worth, or ``partitions`` of them: the threads of a role.
"""

from __future__ import annotations

import secrets
from collections import Counter
from collections.abc import Iterator, Sequence
from dataclasses import dataclass, field
from math import prod

import pyarrow as pa
from pyspark.sql import DataFrame, Observation
from pyspark.sql import functions as F

from silofd.session import materialised

from .elgamal import KeyPair, KeyRing, Pair, encrypt, keygen, multiply
from .groups import Group, base_powers, batch_inverse, power

MAX_CHAIN_VALUES = 1_000_000


@dataclass
class Tally:
    """Modular exponentiations and group elements sent, by step."""

    modexp: Counter = field(default_factory=Counter)
    elements: Counter = field(default_factory=Counter)

    def bytes(self, width: int) -> int:
        return sum(self.elements.values()) * width


@dataclass
class Worker:
    number: int
    keys: KeyPair
    seed: bytes
    share: int = 0

    def init_run(self, group: Group, run: str, share: int | None = None) -> None:
        """A fresh re-encryption secret, or the one a dealer hands out."""
        self.share = share if share is not None else group.secret(self.seed, "share", run)


class SecretDealer:
    """Trusted set-up for parallel chains: shares whose products are one M for every chain of the run."""

    def __init__(self, group: Group, seed: bytes) -> None:
        self.group, self.seed = group, seed

    def deal(self, lengths: Sequence[int], run: str) -> list[list[int]]:
        g, q = self.group, self.group.q
        m = g.secret(self.seed, "M", run)
        out = []
        for c, length in enumerate(lengths):
            first = [g.secret(self.seed, "share", run, c, i) for i in range(length - 1)]
            out.append([*first, m * pow(prod(first, start=1) % q, -1, q) % q])
        return out


def _bases(group: Group, public: int):
    return base_powers(group.g, group), base_powers(public, group)


class Chain:
    """Workers with keys; ``start`` gives them secrets for a run."""

    def __init__(self, group: Group | None = None, workers: int = 3, seed: bytes | None = None, name: str = "chain", partitions: int | None = None) -> None:
        if workers < 1 or partitions is not None and partitions < 1:
            raise ValueError("at least one worker and one partition")
        self.partitions = partitions
        self.group = group or Group.profile("toy256")
        self.seed = seed or secrets.token_bytes(32)
        self.workers = [Worker(i, keygen(self.group, self.seed, name, i), self.seed + f"{name}:{i}".encode()) for i in range(workers)]
        self.ring = KeyRing(self.group, [w.keys for w in self.workers])
        self.run = ""
        self.tally = Tally()

    def start(self, run: str, shares: Sequence[int] | None = None) -> Chain:
        self.run = run
        for i, w in enumerate(self.workers):
            w.init_run(self.group, run, None if shares is None else shares[i])
        return self

    @property
    def exponent(self) -> int:
        """M; no role knows it. For tests."""
        return prod((w.share for w in self.workers), start=1) % self.group.q

    def encrypt_value(self, data: bytes, tag: bytes, source: object) -> Pair:
        g = self.group
        r = g.secret(self.seed, "party", self.run, source, tag, data)
        return encrypt(g, g.hash_to_group(data, tag), self.ring.after(-1), r)

    def hop(self, worker: Worker, c: Pair, draw: int | None = None) -> Pair:
        """One worker's step on one ciphertext; the last worker's c1 is dropped by the caller."""
        g = self.group
        stripped = c[1] * pow(power(c[0], worker.keys.private, g.p), -1, g.p) % g.p
        out = power(c[0], worker.share, g.p), power(stripped, worker.share, g.p)
        if worker is self.workers[-1]:
            return out
        r = draw if draw is not None else g.secret(worker.seed, "hop", self.run, g.to_bytes(c[0]), g.to_bytes(c[1]))
        return multiply(g, out, encrypt(g, 1, self.ring.after(worker.number), r))

    # -- columns ---------------------------------------------------------------------------------------------------------

    def tasks(self, rows: int) -> int:
        """Tasks for so many rows: about a second's work each."""
        per_task = 64 if self.group.p.bit_length() >= 1024 else 1024
        return self.partitions or max(1, min(-(-rows // per_task), 20_000))

    def _map(self, df: DataFrame, keep: list[str], schema: str, build) -> DataFrame:
        """``build()`` gives, once per task, a function from lists of the non-kept columns to lists of (c1, c2)."""
        order = [*keep, *[c for c in df.columns if c not in keep]]
        kept = len(keep)

        def run(batches: Iterator[pa.RecordBatch]) -> Iterator[pa.RecordBatch]:
            work = build()
            for b in batches:
                pairs = work(*(b.column(i).to_pylist() for i in range(kept, b.num_columns)))
                cols = [b.column(i) for i in range(kept)] + [pa.array([p[0] for p in pairs], pa.binary()), pa.array([p[1] for p in pairs], pa.binary())]
                yield pa.RecordBatch.from_arrays(cols, names=[*keep, "c1", "c2"])

        return df.select(*order).mapInArrow(run, schema)

    def encrypt_column(self, df: DataFrame, keep: list[str], schema: str, as_int: bool = False) -> DataFrame:
        """Columns: keep..., value, tag (binary), source. ``value`` is bytes to hash into the group, or a whole number for g^value."""
        group, public, seed, run_id = self.group, self.ring.after(-1), self.seed, self.run

        def build():
            base, joint = _bases(group, public)

            def work(values: list, tags: list, sources: list) -> list[tuple[bytes, bytes]]:
                out = []
                for v, t, s in zip(values, tags, sources, strict=True):
                    r = group.secret(seed, "party", run_id, s, bytes(t), str(v) if as_int else bytes(v))
                    element = group.encode_int(v) if as_int else group.hash_to_group(bytes(v), bytes(t))
                    out.append((group.to_bytes(base.pow(r)), group.to_bytes(element * joint.pow(r) % group.p)))
                return out

            return work

        return self._map(df, keep, schema, build)

    def hop_column(self, df: DataFrame, worker: Worker, keep: list[str], schema: str) -> DataFrame:
        group, run_id, last = self.group, self.run, worker is self.workers[-1]
        public, private, share, seed = self.ring.after(worker.number), worker.keys.private, worker.share, worker.seed

        def build():
            base, joint = (None, None) if last else _bases(group, public)

            def work(c1s: list, c2s: list) -> list[tuple[bytes, bytes]]:
                a, b = [int.from_bytes(x, "big") for x in c1s], [int.from_bytes(x, "big") for x in c2s]
                masks = batch_inverse([power(x, private, group.p) for x in a], group.p)
                out = []
                for x, y, k, raw1, raw2 in zip(a, b, masks, c1s, c2s, strict=True):
                    second = power(y * k % group.p, share, group.p)
                    if last:
                        out.append((b"", group.to_bytes(second)))
                        continue
                    r = group.secret(seed, "hop", run_id, bytes(raw1), bytes(raw2))
                    out.append((group.to_bytes(power(x, share, group.p) * base.pow(r) % group.p), group.to_bytes(second * joint.pow(r) % group.p)))
                return out

            return work

        return self._map(df, keep, schema, build)


def permute(df: DataFrame, partitions: int) -> DataFrame:
    """Orders rows by their first component, fresh randomness in every hop (the second in the last, a token)."""
    return df.repartition(partitions, "c1", "c2").sortWithinPartitions("c1", "c2")


class ValueChain(Chain):
    """``run_values``: (silo, mask, value) to (silo, mask, token), or without silo for ``group_by='none'``."""

    def __init__(self, *args, group_by: str = "party", max_values: int = MAX_CHAIN_VALUES, boundary: str = "shuffle", **kw) -> None:
        super().__init__(*args, **kw)
        if group_by not in ("party", "none") or boundary not in ("shuffle", "table"):
            raise ValueError("group_by is party or none, boundary shuffle or table")
        self.group_by, self.max_values, self.boundary = group_by, max_values, boundary
        self.watched: list[tuple[str, Observation]] = []

    def _watch(self, df: DataFrame, step: str) -> DataFrame:
        """Counts what crosses a boundary while it does."""
        seen = Observation()
        self.watched.append((step, seen))
        return df.observe(seen, F.count(F.lit(1)).alias("rows"), F.sum(F.octet_length("c1") + F.octet_length("c2")).alias("bytes"))

    def measured(self) -> list[tuple[str, int, int]]:
        """(step, rows, bytes) that were seen to cross each boundary, after an action on the tokens."""
        return [(step, seen.get["rows"], seen.get["bytes"] or 0) for step, seen in self.watched]

    def run_values(self, values: DataFrame, n: int | None = None) -> DataFrame:
        """Columns silo int, mask long, value binary (canonical bytes, distinct per silo and mask), ``n`` rows (else they are counted)."""
        keep = ["silo", "mask"] if self.group_by == "party" else ["mask"]
        kinds = {"silo": "silo int", "mask": "mask long"}
        schema = ", ".join([*(kinds[k] for k in keep), "c1 binary, c2 binary"])
        n = values.count() if n is None else n
        if n > self.max_values:
            raise ValueError(f"{n} values exceed the budget of {self.max_values}: encrypting them is infeasible; use congenial mode or a smaller lattice")
        tagged = values.select(*keep, "value", F.encode(F.concat(F.lit(self.run + "|"), F.col("mask").cast("string")), "UTF-8").alias("tag"), F.col("silo").cast("string").alias("source"))
        w, width = len(self.workers), self.tasks(n)
        self.tally.modexp.update({"party": 2 * n, "hop": 5 * n * (w - 1), "last hop": 2 * n})
        self.tally.elements.update({"parties to worker 1": 2 * n, "between workers": 2 * n * (w - 1), "tokens": n})
        end = (lambda df, tag: materialised(df, tag)) if self.boundary == "table" else (lambda df, tag: df)
        cts = end(self._watch(self.encrypt_column(tagged.repartition(width, "source", "mask", "value"), keep, schema), "parties"), "cts")
        for worker in self.workers:
            out = self._watch(self.hop_column(cts, worker, keep, schema), f"worker {worker.number + 1}")
            cts = end(permute(out, width), f"hop{worker.number}")
        return cts.select(*keep, F.col("c2").alias("token"))

    def reveal(self, tokens: DataFrame, column: str = "token") -> DataFrame:
        """A decryption-only round: each worker takes its root, the tokens become group elements again."""
        group, shares = self.group, [w.share for w in self.workers]

        def run(batches: Iterator[pa.RecordBatch]) -> Iterator[pa.RecordBatch]:
            roots = [pow(s, -1, group.q) for s in shares]
            for b in batches:
                out = []
                for t in b.column(0).to_pylist():
                    v = int.from_bytes(t, "big")
                    for r in roots:
                        v = power(v, r, group.p)
                    out.append(group.to_bytes(v))
                yield pa.RecordBatch.from_arrays([b.column(0), pa.array(out, pa.binary())], names=["token", "element"])

        return tokens.select(F.col(column).alias("token")).distinct().mapInArrow(run, "token binary, element binary")

    def token(self, data: bytes, tag: bytes = b"", source: object = 0) -> int:
        """One value through the chain, on the driver."""
        c = self.encrypt_value(data, tag, source)
        for w in self.workers:
            c = self.hop(w, c)
        return c[1]


def token_multiply(group: Group, a: int, b: int) -> int:
    """The token of the product of two elements, from their tokens."""
    return a * b % group.p


def token_divide(group: Group, a: int, b: int) -> int:
    return a * pow(b, -1, group.p) % group.p


def set_sizes(tokens: DataFrame) -> DataFrame:
    """mask, n_union, n_all (tokens that every silo holds): union and intersection cardinality from (silo, mask, token)."""
    silos = tokens.groupBy("mask").agg(F.count_distinct("silo").alias("m"))
    seen = tokens.groupBy("mask", "token").agg(F.count(F.lit(1)).alias("k")).join(F.broadcast(silos), "mask")
    return seen.groupBy("mask").agg(F.count(F.lit(1)).alias("n_union"), F.count_if(F.col("k") == F.col("m")).alias("n_all"))


class SumChain(Chain):
    """Tests whether whole numbers held by different parties add up to zero, and nothing else."""

    def result(self, values: Sequence[int]) -> int:
        g, cs = self.group, []
        for i, v in enumerate(values):
            cs.append(encrypt(g, g.encode_int(v), self.ring.after(-1), g.secret(self.seed, "sum", self.run, i, v)))
        c = cs[0]
        for other in cs[1:]:
            c = multiply(g, c, other)
        for w in self.workers:
            c = self.hop(w, c)
        k, w = len(values), len(self.workers)
        self.tally.modexp.update({"parties": 3 * k, "hops": 5 * w - 3})
        self.tally.elements.update({"parties to worker 1": 2 * k, "between workers": 2 * (w - 1), "result": 1})
        return c[1]

    def is_zero(self, values: Sequence[int]) -> bool:
        return self.result(values) == 1

    def equal(self, a: int, b: int) -> bool:
        return self.is_zero([a, -b])

    def sum_equals(self, values: Sequence[int], target: int) -> bool:
        return self.is_zero([*values, -target])

    def sums_equal(self, xs: Sequence[int], ys: Sequence[int]) -> bool:
        return self.is_zero([*xs, *(-y for y in ys)])

    def is_zero_many(self, inputs: DataFrame) -> DataFrame:
        """Columns cand long, source string, value long; one row per input. Gives cand, zero boolean."""
        grouped = inputs.groupBy("cand").agg(F.sort_array(F.collect_list(F.struct(F.col("source").cast("string").alias("source"), "value"))).alias("inputs"))  # a group has one row per party
        c, k = inputs.agg(F.count_distinct("cand"), F.count(F.lit(1))).first()
        return self._judged(grouped.repartition(self.tasks(4 * k), "cand"), c, k)

    def zeros(self, spark, candidates: list[tuple[int, list[tuple[str, int]]]]) -> set[int]:
        """Which candidates, each a number and its inputs (source, value), add up to zero. One pass for all: they are as few as the edges of a lattice level."""
        k = sum(len(x) for _, x in candidates)
        grouped = spark.createDataFrame(candidates, "cand long, inputs array<struct<source:string,value:long>>").repartition(self.tasks(4 * k), "cand")
        return {r["cand"] for r in self._judged(grouped, len(candidates), k).where("zero").collect()}

    def _judged(self, grouped: DataFrame, c: int, k: int) -> DataFrame:
        """Parties encrypt, the first worker multiplies, all workers hop: a candidate stays in one task from end to end."""
        g, chain = self.group, self

        def run(batches: Iterator[pa.RecordBatch]) -> Iterator[pa.RecordBatch]:
            base, joint = _bases(g, chain.ring.after(-1))
            for b in batches:
                zero = []
                for cand, inputs in zip(b.column(0).to_pylist(), b.column(1).to_pylist(), strict=True):
                    c1 = c2 = 1
                    tag = f"{chain.run}|sum|{cand}".encode()
                    for i in inputs:
                        r = g.secret(chain.seed, "party", chain.run, i["source"], tag, str(i["value"]))
                        c1, c2 = c1 * base.pow(r) % g.p, c2 * g.encode_int(i["value"]) * joint.pow(r) % g.p
                    out = c1, c2
                    for worker in chain.workers:
                        out = chain.hop(worker, out)
                    zero.append(out[1] == 1)
                yield pa.RecordBatch.from_arrays([b.column(0), pa.array(zero, pa.bool_())], names=["cand", "zero"])

        w = len(self.workers)
        self.tally.modexp.update({"parties": 3 * k, "hops": (5 * w - 3) * c})
        self.tally.elements.update({"parties to worker 1": 2 * k, "between workers": 2 * (w - 1) * c, "result": c})
        return grouped.select("cand", "inputs").mapInArrow(run, "cand long, zero boolean")


class ParallelChains:
    """Several chains, of equal or different length, with one M: tokens can be compared across chains."""

    def __init__(self, lengths: Sequence[int], group: Group | None = None, seed: bytes | None = None, assign: str = "by_party", partitions: int | None = None) -> None:
        if assign not in ("by_party", "by_hash"):
            raise ValueError("assign is by_party or by_hash")
        self.group, self.seed, self.assign = group or Group.profile("toy256"), seed or secrets.token_bytes(32), assign
        self.chains = [ValueChain(self.group, n, self.seed, name=f"chain{i}", partitions=partitions) for i, n in enumerate(lengths)]
        self.sums = [SumChain(self.group, n, self.seed, name=f"sum{i}", partitions=partitions) for i, n in enumerate(lengths)]
        self.dealer = SecretDealer(self.group, self.seed)

    def start(self, run: str) -> ParallelChains:
        for chain, sums, shares in zip(self.chains, self.sums, self.dealer.deal([len(c.workers) for c in self.chains], run), strict=True):
            chain.start(run, shares)
            sums.start(run, shares)
        return self

    @property
    def tally(self) -> Tally:
        out = Tally()
        for c in [*self.chains, *self.sums]:
            out.modexp.update(c.tally.modexp)
            out.elements.update(c.tally.elements)
        return out

    def run_values(self, values: DataFrame) -> DataFrame:
        k = len(self.chains)
        number = F.pmod(F.col("silo"), F.lit(k)) if self.assign == "by_party" else F.pmod(F.xxhash64("silo", "mask", "value"), F.lit(k))
        out = None
        for i, chain in enumerate(self.chains):
            part = chain.run_values(values.where(number == i))
            out = part if out is None else out.unionByName(part)
        return out

    def is_zero_many(self, inputs: DataFrame) -> DataFrame:
        """Sums on parallel chains: all inputs of a candidate go to one chain."""
        number, out = F.pmod(F.col("cand"), F.lit(len(self.sums))), None
        for i, chain in enumerate(self.sums):
            part = chain.is_zero_many(inputs.where(number == i))
            out = part if out is None else out.unionByName(part)
        return out
