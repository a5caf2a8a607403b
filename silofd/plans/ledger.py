"""Cost measures: what crossed which boundary, repeats, what each role learns."""

from __future__ import annotations

import math
import time
from collections.abc import Callable, Sequence
from dataclasses import dataclass, field

from pyspark.sql import DataFrame, SparkSession
from pyspark.sql import functions as F

PAIR = 2


@dataclass
class Ledger:
    """One run's messages and cost drivers. Elements are group elements of ``width`` bytes; plain messages are counted in bytes."""

    run: str
    width: int = 384
    rows: list[tuple[str, str, str, int, int]] = field(default_factory=list)
    modexp: int = 0
    n_values: int = 0
    n_edges: int = 0
    measured_bytes: int = 0  # of value chains, as seen at their boundaries
    seconds: float = 0.0

    def sent(self, hop: str, sender: str, receiver: str, elements: int) -> None:
        self.rows.append((hop, sender, receiver, elements, elements * self.width))

    def sent_bytes(self, hop: str, sender: str, receiver: str, n: int) -> None:
        self.rows.append((hop, sender, receiver, 0, n))

    @property
    def bytes(self) -> int:
        return sum(r[4] for r in self.rows)

    @property
    def elements(self) -> int:
        return sum(r[3] for r in self.rows)

    def value_chain(self, n: int, w: int, count_at: str = "moderator") -> None:
        """n values through w workers. Counting at the last worker saves sending the tokens on."""
        self.n_values += n
        self.modexp += n * (5 * w - 1)
        self.sent("parties", "party", "worker 1", PAIR * n)
        for i in range(1, w):
            self.sent(f"hop {i}", f"worker {i}", f"worker {i + 1}", PAIR * n)
        if count_at == "moderator":
            self.sent("tokens", f"worker {w}", "moderator", n)

    def sum_chain(self, candidates: int, inputs: int, w: int) -> None:
        """``inputs`` integers per candidate."""
        self.n_edges += candidates
        self.modexp += candidates * (3 * inputs + 5 * w - 3)
        self.sent("inputs", "party", "worker 1", PAIR * inputs * candidates)
        for i in range(1, w):
            self.sent(f"sum hop {i}", f"worker {i}", f"worker {i + 1}", PAIR * candidates)
        self.sent("result", f"worker {w}", "moderator", candidates)

    def frame(self, spark: SparkSession) -> DataFrame:
        return spark.createDataFrame([(self.run, *r) for r in self.rows] or [], "run string, hop string, sender string, receiver string, elements long, bytes long")


def repeat(task: Callable[[], object], times: int = 3) -> tuple[float, float, object]:
    """Mean and standard error of the seconds of some runs, and the last result."""
    took, out = [], None
    for _ in range(times):
        began = time.perf_counter()
        out = task()
        took.append(time.perf_counter() - began)
    mean = sum(took) / times
    error = math.sqrt(sum((t - mean) ** 2 for t in took) / (times - 1) / times) if times > 1 else 0.0
    return mean, error, out


def overhead(secure: Ledger, plain: Ledger) -> dict[str, float]:
    return {"time": secure.seconds / max(plain.seconds, 1e-9), "bytes": secure.bytes / max(plain.bytes, 1)}


def trend(points: DataFrame, x: str, y: str) -> DataFrame:
    """slope, r2 of y over x: how a measure moves with a parameter."""
    return points.agg(F.regr_slope(y, x).alias("slope"), F.regr_r2(y, x).alias("r2"))


def disclosure(spark: SparkSession, mode: str, ledger: Ledger, m: int, w: int) -> DataFrame:
    """role, sees, count: what each role learns beyond the verdicts."""
    n, e = ledger.n_values, ledger.n_edges
    rows: list[tuple[str, str, int]]
    if mode == "union":
        rows = [("party", "verdict per candidate", e), ("moderator", "tokens, their number per party and how many parties share one", n), ("moderator", "overlap of each attribute set, sum-chain results", e), ("worker before the last", "permuted ciphertexts", n), ("last worker", "tokens", n)]
    elif mode == "congenial":
        rows = [("party", "verdict per candidate", e), ("moderator", "sum-chain results", e), ("worker 1", "encrypted votes", e * (m + 1)), ("later workers", "one ciphertext per candidate", e), ("last worker", "sum-chain results", e)]
    elif mode == "guided":
        rows = [("party", "verdicts, and the congenial set", e), ("moderator", "as in union mode, for fewer attribute sets", n)]
    elif mode in ("plain", "secure-sql"):
        rows = [("moderator", "class values of every silo in plaintext", n)]
    elif mode == "set-intersection":
        rows = [("party", "intersected values in plaintext", n)]
    else:
        raise ValueError(f"no mode {mode}")
    return spark.createDataFrame([(mode, r, s, c, w) for r, s, c in rows], "mode string, role string, sees string, n long, workers int")


def sweep(spark: SparkSession, name: str, points: Sequence[tuple[float, Ledger]]) -> DataFrame:
    """parameter, value, seconds, bytes, elements, modexp, n_values, n_edges."""
    rows = [(name, float(x), led.seconds, led.bytes, led.elements, led.modexp, led.n_values, led.n_edges) for x, led in points]
    return spark.createDataFrame(rows, "parameter string, value double, seconds double, bytes long, elements long, modexp long, n_values long, n_edges long")
