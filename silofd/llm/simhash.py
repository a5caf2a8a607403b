"""SimHash near-dedup by a segment-popcount embedding.

Fingerprints are 64-bit majority votes over XXH64 hashes of word shingles. A fingerprint is mapped to 32 counts, the set bits of its
2-bit segments. The Manhattan distance of two count vectors never exceeds the Hamming distance of the fingerprints, so
pairs within ``THRESHOLD`` bits lie within that distance in the embedding. The grid range join
works on the two halves of the vector: distances over both halves add up, so in one half a pair is at most one
step apart. Each distinct fingerprint enters, per half, its own cell and the cells one step above it; two neighbours
therefore always meet in a cell. Members of a cell are compared exactly (XOR and bit count).

Only distinct fingerprints enter the join, so copies cost one row. A cell that grows past ``block_rows`` is
cut into blocks and each pair of blocks is a group of its own. Dense cells give back the edges of a spanning forest, not all
pairs, so output stays linear while no link between components is lost. Components come
from minimum-label propagation with pointer jumping, each round written to the shared folder.

Semantics. Null, empty and blank texts have fingerprint 0 and link like any other; texts with fewer words than a shingle
hash the whole word sequence. Every row is classed; repeated rows share a class. A null id never names a component
unless all its members' ids are null. Columns other than id and text are not read.
"""

from __future__ import annotations

from itertools import accumulate

import numpy as np
import pyarrow as pa
import xxhash
from pyspark.sql import DataFrame
from pyspark.sql import functions as F

from .common import arrow_map, join_by_key, written

WORDS = 3
THRESHOLD = 3
SEED = 42
BLOCK_ROWS = 2048
SMALL_CELL = 16
HALF_SEGMENTS = 16


def shingle_hashes(text: str | None, words: int = WORDS) -> np.ndarray:
    """XXH64 of every word shingle, repeats included; A-Z lower-cased, words cut at ASCII white space."""
    found = (text or "").encode("utf-8", "surrogatepass").lower().split()
    if not found:
        return np.zeros(0, np.uint64)
    line, digest = b" ".join(found), xxhash.xxh64_intdigest
    if len(found) <= words:
        return np.array([digest(line, SEED)], np.uint64)
    ends = list(accumulate([len(w) + 1 for w in found], initial=0))
    return np.fromiter([digest(line[a : b - 1], SEED) for a, b in zip(ends, ends[words:])], np.uint64, len(found) - words + 1)


def fingerprint(text: str | None, words: int = WORDS) -> int:
    """A bit is 1 if it is set in over half the hashes."""
    hashes = shingle_hashes(text, words)
    n = len(hashes)
    if not n:
        return 0
    bits = np.unpackbits(hashes.astype("<u8").view(np.uint8).reshape(n, 8), axis=1, bitorder="little")
    whole = n // 255 * 255
    ones = bits[whole:].sum(axis=0, dtype=np.uint8).astype(np.int64)
    if whole:
        ones += bits[:whole].reshape(-1, 255, 64).sum(axis=1, dtype=np.uint8).sum(axis=0, dtype=np.int64)
    return int(np.packbits(2 * ones > n, bitorder="little").view("<u8")[0])


def fingerprints(docs: DataFrame, id_col: str = "doc_id", text_col: str = "text", words: int = WORDS) -> DataFrame:
    """doc_id and the fingerprint as a (signed) long."""

    def work(ids: list, texts: list) -> dict[str, list]:
        return {"doc_id": ids, "fp": np.array([fingerprint(t, words) for t in texts], np.uint64).view(np.int64).tolist()}

    return arrow_map(docs, [id_col, text_col], f"doc_id {docs.schema[id_col].dataType.simpleString()}, fp long", work)


def cells(distinct: DataFrame) -> DataFrame:
    """cell, fp, home: the grid cells of every fingerprint (column fp)."""

    def half(number: int):
        bits = F.col("fp").bitwiseAND(0xFFFFFFFF) if number == 0 else F.shiftrightunsigned("fp", 32)
        counts = bits - F.shiftright(bits, 1).bitwiseAND(0x55555555)  # sixteen 2-bit fields, each a segment's popcount
        return (counts + F.lit(number << 40)).alias(f"h{number}")

    def entered(name: str):
        c = F.col(name)
        steps = [F.when(F.shiftright(c, 2 * d).bitwiseAND(3) < 2, c + (1 << 2 * d)) for d in range(HALF_SEGMENTS)]
        return F.concat(F.array(F.struct(c.alias("cell"), F.lit(True).alias("home"))), F.transform(F.array_compact(F.array(*steps)), lambda x: F.struct(x.alias("cell"), F.lit(False).alias("home"))))

    halves = distinct.select("fp", half(0), half(1))
    return halves.select("fp", F.explode(F.concat(entered("h0"), entered("h1"))).alias("c")).select("c.cell", "fp", "c.home")


def _forest(fps: np.ndarray, threshold: int) -> list[tuple[int, int]]:
    """Edges that connect what the links among these fingerprints connect."""
    left, edges = fps.copy(), []
    while len(left):
        seed, left = left[0], left[1:]
        queue = [seed]
        while queue and len(left):
            near = np.bitwise_count(left ^ queue.pop()) <= threshold
            if near.any():
                edges += [(seed, x) for x in left[near]]
                queue += list(left[near])
                left = left[~near]
    return edges


def _cell_links(key: np.ndarray, fps: np.ndarray, home: np.ndarray, threshold: int) -> tuple[np.ndarray, np.ndarray]:
    """Links inside cells; rows are sorted by cell."""
    starts = np.flatnonzero(np.r_[True, key[1:] != key[:-1]]) if len(key) else np.zeros(0, int)
    sizes = np.diff(np.r_[starts, len(key)])
    end = np.repeat(starts + sizes, sizes)
    small = np.repeat((sizes <= SMALL_CELL) & (sizes > 1), sizes)
    at = np.flatnonzero(small)
    a, b = [], []
    for step in range(1, SMALL_CELL):
        at = at[at + step < end[at]]
        if not len(at):
            break
        hit = at[(np.bitwise_count(fps[at] ^ fps[at + step]) <= threshold) & (home[at] | home[at + step])]
        a.append(fps[hit])
        b.append(fps[hit + step])
    for start, size in zip(starts[sizes > SMALL_CELL], sizes[sizes > SMALL_CELL], strict=True):
        edges = _forest(np.unique(fps[start : start + size]), threshold)
        a.append(np.array([x for x, _ in edges], np.uint64))
        b.append(np.array([y for _, y in edges], np.uint64))
    return (np.concatenate(a), np.concatenate(b)) if a else (np.zeros(0, np.uint64), np.zeros(0, np.uint64))


def links(distinct: DataFrame, threshold: int = THRESHOLD, block_rows: int = BLOCK_ROWS) -> DataFrame:
    """a, b: edges among distinct fingerprints whose components are those of all pairs within ``threshold`` (3 at most) bits."""
    if not 0 <= threshold <= 3:
        raise ValueError("two halves one step apart cover at most 3 bits")
    rows = cells(distinct)
    homes = cells(distinct).where("home").groupBy("cell").agg(F.count(F.lit(1)).alias("n")).where(F.col("n") > block_rows)
    crowded = homes.limit(1).count() > 0
    if crowded:
        # cells that crowded homes touch: themselves and those one step above
        counts = F.col("cell").bitwiseAND((1 << 40) - 1)
        steps = [F.when(F.shiftright(counts, 2 * d).bitwiseAND(3) < 2, F.col("cell") + (1 << 2 * d)) for d in range(HALF_SEGMENTS)]
        touched = homes.select("n", F.explode(F.concat(F.array("cell"), F.array_compact(F.array(*steps)))).alias("cell"))
        parts = written(touched.groupBy("cell").agg(F.sum("n").alias("n")).withColumn("parts", F.ceil(F.col("n") / block_rows).cast("int")), "crowded")
        total = parts.agg(F.sum("n")).first()[0]
        rows = join_by_key(rows, parts, "cell", "n", total, "left").withColumn("parts", F.coalesce("parts", F.lit(1)))
        mine = F.pmod(F.xxhash64("fp"), F.col("parts")).cast("int")
        other = rows.withColumn("mine", mine).withColumn("other", F.explode(F.sequence(F.lit(0), F.col("parts") - 1)))
        rows = other.select("cell", "fp", "home", F.least("mine", "other").alias("i"), F.greatest("mine", "other").alias("j"))
    else:
        rows = rows.select("*", F.lit(0).alias("i"), F.lit(0).alias("j"))
    group = ["cell", "i", "j"]
    rows = rows.select("fp", "home", F.when((F.col("i") == 0) & (F.col("j") == 0), F.col("cell")).otherwise(F.xxhash64(*group)).alias("k"), *group)
    rows = rows.repartition("k").sortWithinPartitions("k").select("k", "fp", "home")
    schema = pa.schema([("a", pa.int64()), ("b", pa.int64())])

    def found(key: np.ndarray, fps: np.ndarray, home: np.ndarray) -> pa.RecordBatch:
        a, b = _cell_links(key, fps, home, threshold)
        return pa.RecordBatch.from_arrays([pa.array(x.view(np.int64)) for x in (a, b)], schema=schema)

    def run(batches):
        key, fps, home = np.zeros(0, np.int64), np.zeros(0, np.uint64), np.zeros(0, bool)
        for batch in batches:
            key = np.r_[key, batch.column(0).to_numpy()]
            fps = np.r_[fps, batch.column(1).to_numpy().view(np.uint64)]
            home = np.r_[home, batch.column(2).to_numpy(zero_copy_only=False)]
            if len(key) and (cut := int(np.searchsorted(key, key[-1]))):
                yield found(key[:cut], fps[:cut], home[:cut])
                key, fps, home = key[cut:], fps[cut:], home[cut:]
        if len(key):
            yield found(key, fps, home)

    pairs = rows.mapInArrow(run, "a long, b long")
    return pairs.select(F.least("a", "b").alias("a"), F.greatest("a", "b").alias("b")).distinct()


def components(edges: DataFrame) -> DataFrame:
    """v, label: the smallest vertex that each vertex of (a, b) can reach. Hubs and large components are joined without a shuffle."""
    edges = written(edges, "edges")
    both = edges.select(F.col("a").alias("u"), F.col("b").alias("v")).union(edges.select("b", "a"))
    first = both.groupBy("v").agg(F.min("u").alias("m"), F.count(F.lit(1)).alias("degree"))
    labels = written(first.select("v", "degree", F.least("v", "m").alias("label"), F.col("v").alias("before")), "labels")
    ends, vertices = labels.agg(F.sum("degree"), F.count("v")).first()
    while labels.where("label <> before").limit(1).count():
        heard = join_by_key(both, labels.select(F.col("v").alias("u"), "label", "degree"), "u", "degree", ends).groupBy("v").agg(F.min("label").alias("heard"))
        lower = written(labels.join(heard, "v").select("v", "degree", F.least("label", "heard").alias("l"), F.col("label").alias("before")), "lower")
        jump = labels.select(F.col("v").alias("l"), F.col("label").alias("further")).join(lower.groupBy("l").agg(F.count(F.lit(1)).alias("n")), "l")
        labels = written(join_by_key(lower, jump, "l", "n", vertices).select("v", "degree", F.least("l", "further").alias("label"), "before"), "labels")
    return labels.select("v", "label")


def named(vertices: DataFrame, labels: DataFrame) -> DataFrame:
    """v, component_id, n: ``vertices`` has v, first_id and n (its rows), ``labels`` those of ``components``."""
    known = written(vertices.select("v", "first_id", "n").join(labels, "v", "left").withColumn("label", F.coalesce("label", "v")), "named")
    of = known.groupBy("label").agg(F.min("first_id").alias("component_id"), F.count(F.lit(1)).alias("members"))
    return written(join_by_key(known, of, "label", "members", known.count()).select("v", "component_id", "n"), "classes")


def classes(docs: DataFrame, id_col: str = "doc_id", text_col: str = "text", words: int = WORDS, threshold: int = THRESHOLD, block_rows: int = BLOCK_ROWS) -> DataFrame:
    """doc_id, fp, component_id (smallest id reachable) of every row."""
    ledger = written(fingerprints(docs, id_col, text_col, words), "simhash")
    distinct = written(ledger.groupBy("fp").agg(F.min("doc_id").alias("first_id"), F.count(F.lit(1)).alias("n")), "distinct")
    found = components(links(distinct.select("fp"), threshold, block_rows))
    of = named(distinct.withColumnRenamed("fp", "v"), found).withColumnRenamed("v", "fp")
    total = of.agg(F.sum("n")).first()[0] or 0
    return join_by_key(ledger, of, "fp", "n", total).select("doc_id", "fp", "component_id")


def representatives(docs: DataFrame, id_col: str = "doc_id", text_col: str = "text", **kw) -> DataFrame:
    """The input rows, all columns, of one document per component: that with the smallest id."""
    keep = classes(docs, id_col, text_col, **kw).where(F.col("doc_id").eqNullSafe(F.col("component_id"))).select(F.col("doc_id").alias("_stay")).distinct()
    # one plan at every size: the ids that stay grow with the input, so they are never broadcast
    return docs.join(keep.hint("merge"), docs[id_col].eqNullSafe(keep["_stay"]), "left_semi")
