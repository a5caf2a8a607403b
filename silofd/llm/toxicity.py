"""Toxicity: Levenshtein automata intersected with a lexicon trie, context windows, a small logistic model.

The lexicon is learnt from labelled rows: whole words and word stems (prefixes) whose presence speaks for the label. It is
held as a trie. Each whole-word entry of ``FUZZY_LENGTH`` letters or more also accepts words at edit distance
one: the product of the trie with a Levenshtein automaton, made deterministic lazily and shared by all words of a worker. Every hit is
weighed by its window: quotation marks around it and reporting verbs lower the weight, second-person words
raise it. A document's features (strongest hit, sum, density) go through a logistic model fitted on the same rows.

Learning reads at most ``max_labelled`` labelled documents (those with the smallest hash of their id), of which
near-copies, told by min-hashes over their words, count once. Rows held out (crc32 of the id as text divisible by
``FOLDS``) are never learnt from. Labels, language, source and id are no inputs of a score. Everything else covers whole texts
of all documents.

Semantics. Null and wordless texts score as texts without hits. Repeated rows score alike. Without
labels of both kinds every document scores 0. A null id is never labelled and not held out. Columns other than id and
text are not read by ``score``; ``clean_rows`` passes all columns.
"""

from __future__ import annotations

import math
import re
import zlib
from dataclasses import dataclass, field

import numpy as np
from pyspark.sql import Column, DataFrame
from pyspark.sql import functions as F

from .common import arrow_map, per_task, require, written

FOLDS = 5
MAX_LABELLED = 12_000
STEM = range(4, 9)
FUZZY_LENGTH = 5
FUZZY_SHARE = 0.6
WINDOW = 6
QUOTED, REPORTED, ADDRESSED = 0.4, 0.7, 1.2
THRESHOLD = 0.5
CACHE_TOKENS = 150_000
# Cue words of the context windows.
REPORTING = frozenset("said says called calls wrote quote quoted quotes term word words slur sagte nannte wort dit disait mot appelle dijo dice palabra llama".split())
SECOND_PERSON = frozenset("you your yours you're youre yourself u du dich dir dein deine ihr euch tu te toi ton ta tes vous votre usted tú ti eres".split())
_QUOTES = "\"“”„«»‘’`"
_EDGES = re.compile(r"^\W+|[\W_]+$")


def held_out(id_col: str = "doc_id") -> Column:
    return F.coalesce(F.crc32(F.col(id_col).cast("string")) % FOLDS == 0, F.lit(False))


def tokens(text: str | None) -> list[str]:
    return (text or "").lower().split()


def core(token: str) -> str:
    """A token without the marks around it."""
    return token if token.isalpha() else _EDGES.sub("", token)


def features(word: str) -> list[str]:
    """What an entry can be: the whole word (marked by $) and its stems."""
    return [word + "$"] + [word[:k] for k in STEM if k <= len(word)]


class LexiconAutomaton:
    """Deterministic product of the lexicon trie and distance-one Levenshtein automata, built as words need it.

    A state is a set of (trie node, edits so far). Reading a letter keeps exact moves; with no edit spent it also
    inserts, substitutes, and deletes ahead. A node reached exactly may end a stem; whole words end at either."""

    def __init__(self, entries: list[str], fuzzy: set[str]) -> None:
        self.next: list[dict[str, int]] = [{}]
        self.stem: list[str | None] = [None]
        self.word: list[str | None] = [None]
        self.may_bend: list[bool] = [False]
        for entry in entries:
            node = 0
            path = [0]
            for c in entry.removesuffix("$"):
                if c not in self.next[node]:
                    self.next[node][c] = len(self.next)
                    self.next.append({})
                    self.stem.append(None)
                    self.word.append(None)
                    self.may_bend.append(False)
                node = self.next[node][c]
                path.append(node)
            if entry.endswith("$"):
                self.word[node] = entry
            else:
                self.stem[node] = entry
            if entry in fuzzy:
                for n in path:
                    self.may_bend[n] = True
        self.fuzzy = fuzzy
        self.states: dict[frozenset, int] = {}
        self.sets: list[frozenset] = []
        self.moves: list[dict[str, int]] = []
        self.accepts: list[tuple[str | None, str | None, str | None]] = []
        self.start = self._state(frozenset(self._ahead({(0, 0)})))

    def _ahead(self, configurations: set[tuple[int, int]]) -> set[tuple[int, int]]:
        """Closure under deletion: one letter of the entry may be skipped."""
        out = set(configurations)
        for node, edits in configurations:
            if edits == 0 and self.may_bend[node]:
                out |= {(child, 1) for child in self.next[node].values() if self.may_bend[child]}
        return out

    def _state(self, configurations: frozenset) -> int:
        if (known := self.states.get(configurations)) is not None:
            return known
        number = self.states[configurations] = len(self.sets)
        self.sets.append(configurations)
        self.moves.append({})
        exact = [n for n, e in configurations if e == 0]
        bent = [n for n, e in configurations if e == 1 and self.word[n] in self.fuzzy]
        stem = next((self.stem[n] for n in exact if self.stem[n]), None)
        word = next((self.word[n] for n in exact if self.word[n]), None)
        self.accepts.append((stem, word, min((self.word[n] for n in bent), default=None)))
        return number

    def _move(self, state: int, c: str) -> int:
        out: set[tuple[int, int]] = set()
        for node, edits in self.sets[state]:
            if (child := self.next[node].get(c)) is not None and (edits == 0 or self.may_bend[child]):
                out.add((child, edits))
            if edits == 0 and self.may_bend[node]:
                out.add((node, 1))
                out |= {(other, 1) for other in self.next[node].values() if self.may_bend[other]}
        to = self._state(frozenset(self._ahead(out))) if out else -1
        self.moves[state][c] = to
        return to

    def match(self, word: str) -> tuple[str, bool] | None:
        """(entry, exact) of the word: whole word first, then the longest stem, then a misspelling."""
        state, stem, moves = self.start, None, self.moves
        for c in word:
            to = moves[state].get(c)
            if to is None:
                to = self._move(state, c)
            if to < 0:
                return (stem, True) if stem else None
            state = to
            stem = self.accepts[state][0] or stem
        _, exact, bent = self.accepts[state]
        if exact:
            return exact, True
        if stem:
            return stem, True
        return (bent, False) if bent else None


@dataclass
class Model:
    weights: dict[str, float] = field(default_factory=dict)  # entry (word$ or stem) -> log odds
    fuzzy: set[str] = field(default_factory=set)
    coefficients: list[float] = field(default_factory=lambda: [0.0, 0.0, 0.0])
    intercept: float = -math.inf

    def score(self, x: list[float]) -> float:
        z = self.intercept + sum(a * b for a, b in zip(self.coefficients, x, strict=True))
        return 0.0 if z < -700 else 1.0 / (1.0 + math.exp(-z))


class Matcher:
    def __init__(self, entries: list[str], fuzzy: set[str]) -> None:
        self.automaton = LexiconAutomaton(sorted(entries), fuzzy)
        self.known: dict[str, tuple[str, bool] | None] = {}

    def hits(self, found: list[str]) -> list[tuple[str, bool, float]]:
        """(entry, exact, context factor) of every hit."""
        known = self.known
        if len(known) > CACHE_TOKENS:
            known.clear()
        distinct = set(found)
        for t in distinct.difference(known):
            known[t] = self.automaton.match(core(t))
        hit = {t for t in distinct if known[t]}
        return [(*known[t], context(found, i)) for i, t in enumerate(found) if t in hit] if hit else []


def context(found: list[str], at: int) -> float:
    """Window score: near 1 for plain use, lower inside quotation or report, higher when someone is addressed."""
    before, after = found[max(0, at - WINDOW) : at], found[at + 1 : at + 1 + WINDOW]
    token, factor = found[at], 1.0
    opened = sum(map("".join(before).count, _QUOTES)) % 2 == 1 or token[0] in _QUOTES
    closed = any(q in t for t in after for q in _QUOTES) or (len(token) > 1 and any(q in token[1:] for q in _QUOTES))
    around = {core(t) for t in (*before, *after)}
    if opened and closed:
        factor *= QUOTED
    if around & REPORTING:
        factor *= REPORTED
    if around & SECOND_PERSON:
        factor *= ADDRESSED
    return factor


def summary(hits: list[tuple[str, bool, float]] | list, n_tokens: int, weights: dict[str, float]) -> list[float]:
    """Strongest hit, logarithm of the sum, logarithm of the sum per hundred words."""
    values = [weights[e] * (1.0 if exact else FUZZY_SHARE) * factor for e, exact, factor in hits]
    total = sum(values)
    return [max(values, default=0.0), math.log1p(total), math.log1p(100.0 * total / max(n_tokens, 1))]


def sketch(words: set[str]) -> int:
    """Three min-hashes in one number: near-copies mostly share it, other texts hardly ever."""
    codes = [zlib.crc32(w.encode("utf-8", "surrogatepass")) for w in words]
    if not codes:
        return 0
    a, b, c = (min(x * odd & 0xFFFFFFFF for x in codes) for odd in (0x9E3779B1, 0x85EBCA77, 0xC2B2AE3D))
    return a ^ b << 15 ^ c << 31


def training_rows(docs: DataFrame, labels: DataFrame, id_col: str, text_col: str, max_labelled: int) -> DataFrame:
    """words (distinct cores), tokens, toxic: at most ``max_labelled`` labelled documents, near-copies once."""
    known = labels.where(F.col("toxic").isNotNull() & F.col("doc_id").isNotNull() & ~held_out("doc_id"))
    known = known.groupBy("doc_id").agg(F.max(F.col("toxic").cast("int")).alias("toxic"))
    picked = known.orderBy(F.xxhash64("doc_id"), "doc_id").limit(max_labelled)  # bounded, hence safe to broadcast
    rows = docs.select(F.col(id_col).alias("_id"), F.col(text_col).alias("_text")).join(F.broadcast(picked), F.col("_id") == F.col("doc_id"))

    def digest(texts: list, marks: list) -> dict[str, list]:
        found = [{core(t) for t in tokens(x)} - {""} for x in texts]
        return {"sketch": [sketch(f) for f in found], "text": texts, "toxic": marks}

    sketched = arrow_map(rows, ["_text", "toxic"], "sketch long, text string, toxic int", digest)
    # of near-copies always the same one, so that a repeated fit gives the same model
    return written(sketched.groupBy("sketch", "toxic").agg(F.min("text").alias("text")).select("text", "toxic"), "toxicity-train")


def count_features(rows: DataFrame) -> DataFrame:
    """feature, n: documents with each feature, summed per task before they move."""

    @per_task
    def factory():
        def work(texts: list) -> dict[str, list]:
            counts: dict[str, int] = {}
            for x in texts:
                seen = {f for w in {core(t) for t in tokens(x)} if w for f in features(w)}
                for f in seen:
                    counts[f] = counts.get(f, 0) + 1
            return {"feature": list(counts), "n": list(counts.values())}

        return work

    return arrow_map(rows, ["text"], "feature string, n long", factory).groupBy("feature").agg(F.sum("n").alias("n"))


def telling(common: DataFrame, other: DataFrame, n_pos: int, n_neg: int, n_candidates: int) -> DataFrame:
    """feature, p, n: the candidates (feature, n) that pass the rule of ``choose_entries``, with a hair to spare for rounding."""
    both = common.withColumnRenamed("n", "p").join(other, "feature", "left").select("feature", "p", F.coalesce("n", F.lit(0)).alias("n"))
    p, n, base = F.col("p"), F.col("n"), n_pos / (n_pos + n_neg)
    weight = F.log((p + 0.5) / (n_pos + 1)) - F.log((n + 0.5) / (n_neg + 1))
    evidence = p * F.log(p / ((p + n) * base)) + F.when(n > 0, n * F.log(n / ((p + n) * (1 - base)))).otherwise(0.0)
    return both.where((evidence >= math.log(max(n_candidates, 1)) + 3.0 - 1e-6) & (weight >= 1.0 - 1e-6))


def choose_entries(positive: dict[str, int], negative: dict[str, int], n_pos: int, n_neg: int, n_candidates: int) -> dict[str, float]:
    """Features that tell the classes apart beyond chance, with log-odds weights; of nested ones with equal support the longest."""
    base = n_pos / (n_pos + n_neg)
    needed = math.log(max(n_candidates, 1)) + 3.0
    weights: dict[str, float] = {}
    for f, p in positive.items():
        n = negative.get(f, 0)
        weight = math.log((p + 0.5) / (n_pos + 1)) - math.log((n + 0.5) / (n_neg + 1))
        evidence = p * math.log(p / ((p + n) * base)) + (n * math.log(n / ((p + n) * (1 - base))) if n else 0.0)
        if evidence >= needed and weight >= 1.0:
            weights[f] = weight
    support = {f: (positive[f], negative.get(f, 0)) for f in weights}
    by_stem: dict[str, list[str]] = {}
    for f in weights:
        for k in STEM:
            if k < len(f):
                by_stem.setdefault(f[:k], []).append(f)
    kept = {}
    for f, w in weights.items():
        longer = [g for g in by_stem.get(f, []) if g != f] if not f.endswith("$") else []
        # a stem that one longer entry explains as often says nothing more
        if not any(support[g][0] >= 0.9 * support[f][0] for g in longer):
            kept[f] = w
    # an entry below an equally pure stem adds nothing either
    return {f: w for f, w in kept.items() if not any(f[:k] in kept and f[:k] != f and kept[f[:k]] >= w - 0.5 and support[f][0] < 0.9 * support[f[:k]][0] for k in STEM if k < len(f))}


def fit_logistic(x: np.ndarray, y: np.ndarray, ridge: float = 1e-2, steps: int = 60) -> tuple[list[float], float]:
    """Newton steps for a ridge-penalised logistic model."""
    design = np.c_[x, np.ones(len(x))]
    beta, penalty = np.zeros(design.shape[1]), np.diag([ridge] * x.shape[1] + [ridge / 10])
    for _ in range(steps):
        p = 1.0 / (1.0 + np.exp(-np.clip(design @ beta, -30, 30)))
        gradient = design.T @ (p - y) + penalty @ beta
        hessian = (design * np.maximum(p * (1 - p), 1e-6)[:, None]).T @ design + penalty
        step = np.linalg.solve(hessian, gradient)
        beta -= step * min(1.0, 5.0 / max(np.abs(step).max(), 1e-9))
        if np.abs(step).max() < 1e-6:
            break
    return beta[:-1].tolist(), float(beta[-1])


def fit(docs: DataFrame, labels: DataFrame, id_col: str = "doc_id", text_col: str = "text", max_labelled: int = MAX_LABELLED) -> Model:
    require(docs, id_col, text_col)
    rows = training_rows(docs, labels, id_col, text_col, max_labelled)
    sizes = {r["toxic"]: r["n"] for r in rows.groupBy("toxic").agg(F.count(F.lit(1)).alias("n")).collect()}
    n_pos, n_neg = sizes.get(1, 0), sizes.get(0, 0)
    if not n_pos or not n_neg:
        return Model()
    common = written(count_features(rows.where("toxic = 1")).where(F.col("n") >= max(3, n_pos // 400)), "toxicity-features")
    n_candidates = common.count()
    told = telling(common, count_features(rows.where("toxic = 0")), n_pos, n_neg, n_candidates).orderBy(F.desc("p"), "feature").collect()
    weights = choose_entries({r["feature"]: r["p"] for r in told}, {r["feature"]: r["n"] for r in told}, n_pos, n_neg, n_candidates)
    fuzzy = {e for e in weights if e.endswith("$") and len(e) > FUZZY_LENGTH}
    entries = list(weights)

    @per_task
    def factory():
        matcher = Matcher(entries, fuzzy)

        def work(texts: list, marks: list) -> dict[str, list]:
            out: dict[str, list] = {"hits": [], "n": [], "toxic": marks}
            for x in texts:
                found = tokens(x)
                sums: dict[tuple[str, bool], list[float]] = {}
                for entry, exact, factor in matcher.hits(found):
                    s = sums.setdefault((entry, exact), [0.0, 0.0])
                    s[0] += factor
                    s[1] = max(s[1], factor)
                out["hits"].append([{"entry": e, "exact": k, "total": s[0], "most": s[1]} for (e, k), s in sums.items()])
                out["n"].append(len(found))
            return out

        return work

    seen = arrow_map(rows, ["text", "toxic"], "hits array<struct<entry:string,exact:boolean,total:double,most:double>>, n long, toxic int", factory).collect()  # at most max_labelled rows
    bent: dict[str, list[int]] = {e: [0, 0] for e in fuzzy}
    for r in seen:
        for h in r["hits"]:
            if not h["exact"]:
                bent[h["entry"]][r["toxic"]] += 1
    fuzzy = {e for e, (clean, toxic) in bent.items() if clean * n_pos <= 0.1 * max(toxic, 0.5) * n_neg and clean <= toxic + 1}
    x, y = [], []
    for r in seen:
        used = [h for h in r["hits"] if h["exact"] or h["entry"] in fuzzy]
        scale = [weights[h["entry"]] * (1.0 if h["exact"] else FUZZY_SHARE) for h in used]
        total = sum(s * h["total"] for s, h in zip(scale, used, strict=True))
        x.append([max((s * h["most"] for s, h in zip(scale, used, strict=True)), default=0.0), math.log1p(total), math.log1p(100.0 * total / max(r["n"], 1))])
        y.append(r["toxic"])
    rows_in_order = np.array(sorted((*a, b) for a, b in zip(x, y, strict=True)), float)  # sums in one order, whatever the order of the tasks
    coefficients, intercept = fit_logistic(rows_in_order[:, :-1], rows_in_order[:, -1])
    return Model(weights, fuzzy, coefficients, intercept)


def scorer(model: Model):
    """A factory of ``texts -> scores``."""

    def factory():
        matcher = Matcher(list(model.weights), model.fuzzy)

        def scores(texts: list) -> list[float]:
            out = []
            for x in texts:
                found = tokens(x)
                out.append(model.score(summary(matcher.hits(found), len(found), model.weights)))
            return out

        return scores

    return factory


def score(docs: DataFrame, model: Model, id_col: str = "doc_id", text_col: str = "text") -> DataFrame:
    """id, score of every row."""

    @per_task
    def factory():
        scores = scorer(model)()
        return lambda ids, texts: {id_col: ids, "score": scores(texts)}

    return arrow_map(docs, [id_col, text_col], f"{id_col} {docs.schema[id_col].dataType.simpleString()}, score double", factory)


def clean_rows(docs: DataFrame, model: Model, text_col: str = "text", threshold: float = THRESHOLD) -> DataFrame:
    """The documents that score below the threshold, all columns."""
    require(docs, text_col)
    make, place, schema = scorer(model), docs.columns.index(text_col), docs.schema

    def run(batches):
        import pyarrow as pa

        scores = make()
        for batch in batches:
            for at in range(0, batch.num_rows, 256):
                piece = batch.slice(at, 256)
                yield piece.filter(pa.array([s < threshold for s in scores(piece.column(place).to_pylist())], pa.bool_()))

    return docs.mapInArrow(run, schema)
