"""Near-dedup by exact shingle similarity, its candidates from grids over a wide SimHash.

Two texts are near copies when the sets of their ``WORDS``-word shingles have a Jaccard similarity of ``SIMILARITY`` or more. Texts
of one set are one vertex. A vertex has a 256-bit SimHash, read as the set bits of its 128 two-bit segments. At similarity
0.8 some 39 of 256 bits differ, too many for one grid with every neighbour cell, so ``GRIDS`` grids over ``SEGMENTS`` segments
each are joined on equal cells; a pair that agrees on one grid meets. Those who meet and differ in at most ``RADIUS`` of the first
128 bits are candidates. A candidate whose 256 bits differ in at most ``WIDE_RADIUS`` and whose sets may be similar by size and
bitmap is checked on the shingles of both texts. The bitmap has a bit for each value that a shingle's hash takes modulo its
width; a bit that only one set has stands for a shingle, or more, that the other lacks, so this bound loses no similar pair. The cells
apply all this to their pairs: at first with the bitmap folded to 128 bits, which bounds as safely, less tightly and moves less.

A cell with over twice as many candidates as members gives a spanning forest first. Its edges are checked, and those of its members that the checked
edges leave in different components meet once more, all pairs of them; so no candidate that could join two components
goes unchecked, and a large group of near copies costs no square. Of the edges that hold, each task of a million gives a spanning forest
to the labelling, whose joins thus grow with the members of a group, not with the grids that its pairs met on.

Semantics. Words and cases as in ``simhash``. Texts without words are one vertex and near to no other. A null id never names a component
unless all its members' ids are null. Columns other than id and text are not read.
"""

from __future__ import annotations

import numpy as np
import pyarrow as pa
import xxhash
from pyspark.sql import DataFrame
from pyspark.sql import functions as F

from .common import arrow_map, join_by_key, marks, with_mark, written
from .simhash import components, named, shingle_hashes

WORDS = 5
SIMILARITY = (4, 5)  # as a fraction, so that the check is one of whole numbers
LANES = 4
SEGMENTS = 8
ROUNDS = 6
RADIUS = 36
WIDE_RADIUS = 56  # three standard deviations beyond what similarity 0.8 lets expect
MAP_WORDS = 8
FOLDED = 2  # words of the bitmap that the first pass carries through all grids
SMALL_CELL = 32
SQUARE_CELL = 2048
FOREST_EDGES = 1 << 20  # of a task
_SEGMENTS_ALL = 32 * LANES
_GRIDS = np.concatenate([np.random.RandomState(k).permutation(_SEGMENTS_ALL)[: _SEGMENTS_ALL // SEGMENTS * SEGMENTS].reshape(-1, SEGMENTS) for k in range(ROUNDS)])
GRIDS = len(_GRIDS)
_WORDS = [f"w{k}" for k in range(LANES)]
_MAPS = [f"m{k}" for k in range(MAP_WORDS)]
_LANE = (np.arange(1, LANES + 1, dtype=np.uint64) * np.uint64(0x9E3779B97F4A7C15))[None, :]


def shingles(text: str | None) -> np.ndarray:
    """The sorted distinct shingle hashes."""
    return np.unique(shingle_hashes(text, WORDS))


def similar(a: np.ndarray, b: np.ndarray) -> bool:
    return _may_be_similar(len(a), len(b), len(np.intersect1d(a, b, assume_unique=True)))


def wide_fingerprint(hashes: np.ndarray) -> np.ndarray:
    """``LANES`` words; a bit is 1 if it is set in over half the hashes, which each lane mixes anew."""
    n = len(hashes)
    x = hashes[:, None] + _LANE
    x = (x ^ (x >> np.uint64(30))) * np.uint64(0xBF58476D1CE4E5B9)
    x = (x ^ (x >> np.uint64(27))) * np.uint64(0x94D049BB133111EB)
    x ^= x >> np.uint64(31)
    bits = np.unpackbits(x.astype("<u8").view(np.uint8).reshape(n, 8 * LANES), axis=1, bitorder="little")
    ones = np.zeros(64 * LANES, np.int64)
    for k in range(0, n, 255):
        ones += bits[k : k + 255].sum(axis=0, dtype=np.uint8)
    return np.packbits(2 * ones > n, bitorder="little").view("<u8")


def bitmap(hashes: np.ndarray) -> np.ndarray:
    """``MAP_WORDS`` words; the bit of every hash modulo their width is 1."""
    bits = np.zeros(64 * MAP_WORDS, bool)
    bits[(hashes % np.uint64(len(bits))).astype(np.intp)] = True
    return np.packbits(bits, bitorder="little").view("<u8")


def cell_numbers(words: np.ndarray) -> np.ndarray:
    """A row of ``GRIDS`` cells for every row of ``LANES`` words."""
    bits = np.unpackbits(np.ascontiguousarray(words).view(np.uint8).reshape(len(words), 8 * LANES), axis=1, bitorder="little")
    counts = bits.reshape(len(words), _SEGMENTS_ALL, 2).sum(axis=2, dtype=np.int32)
    return counts[:, _GRIDS] @ (3 ** np.arange(SEGMENTS, dtype=np.int32)) + (np.arange(GRIDS, dtype=np.int32) * 3**SEGMENTS)[None, :]


def ledger(docs: DataFrame, id_col: str, text_col: str) -> DataFrame:
    """doc_id, place (hash of id and text), v (hash of the shingle set), size (of that set), w0 .. w3 (SimHash), m0 .. m7 (bitmap) of every row."""

    def work(ids: list, texts: list, places: list) -> dict[str, list]:
        sets = [shingles(t) for t in texts]
        prints = np.array([np.r_[wide_fingerprint(s), bitmap(s)] for s in sets], np.uint64).reshape(-1, LANES + MAP_WORDS).view(np.int64)
        vertices = np.array([xxhash.xxh64_intdigest(s.tobytes()) for s in sets], np.uint64).view(np.int64)
        return {"doc_id": ids, "place": places, "v": vertices, "size": [len(x) for x in sets]} | {w: prints[:, k] for k, w in enumerate(_WORDS + _MAPS)}

    rows = docs.select(F.col(id_col).alias("doc_id"), F.col(text_col).alias("text"), F.xxhash64(id_col, text_col).alias("place"))
    return arrow_map(rows, ["doc_id", "text", "place"], f"doc_id {docs.schema[id_col].dataType.simpleString()}, place long, v long, size long, " + ", ".join(f"{w} long" for w in _WORDS + _MAPS), work)


def gridded(vertices: DataFrame, wide: bool = False) -> DataFrame:
    """cell, v, label, w0 .. w3, size and the bitmap (if ``wide``, else folded to ``FOLDED`` words): every vertex in its cell of each grid."""
    carried = [*_WORDS, "size", *(_MAPS if wide else _MAPS[:FOLDED])]
    taken = [*_WORDS, "size", *_MAPS]

    def work(v: list, label: list, *taken_columns: list) -> dict[str, np.ndarray]:
        given = dict(zip(taken, (np.array(x, np.int64) for x in taken_columns), strict=True))
        words = np.array([given[w] for w in _WORDS]).T.copy()
        if not wide:
            given |= {_MAPS[k]: np.bitwise_or.reduce([given[m] for m in _MAPS[k::FOLDED]]) for k in range(FOLDED)}
        columns = {"v": v, "label": label} | {c: given[c] for c in carried}
        return {"cell": cell_numbers(words.view(np.uint64)).ravel()} | {k: np.repeat(np.array(x, np.int64), GRIDS) for k, x in columns.items()}

    return arrow_map(vertices, ["v", "label", *taken], "cell int, v long, label long, " + ", ".join(f"{c} long" for c in carried), work)


def _near(w: np.ndarray, a, b) -> np.ndarray:
    """Rows of ``w``: two lanes, or all lanes, the set sizes and bitmaps, folded or not. With more than two lanes (``a`` a place or
    places, ``b`` places), what they rule out is left out at once."""
    apart = np.bitwise_count(w[0][a] ^ w[0][b]).astype(np.int16) + np.bitwise_count(w[1][a] ^ w[1][b])
    near = apart <= RADIUS
    if len(w) == 2 or not near.any():
        return near
    near &= apart + np.bitwise_count(w[2][a] ^ w[2][b]) + np.bitwise_count(w[3][a] ^ w[3][b]) <= WIDE_RADIUS
    at = np.flatnonzero(near)
    # positions of a matrix of pairs are those of its flat copy
    a, b = (np.broadcast_to(x, near.shape).ravel()[at] for x in (a, b))
    maps, sizes = w[LANES + 1 :], w[LANES].astype(np.int64)
    only_a = np.bitwise_count(maps[:, a] & ~maps[:, b]).sum(axis=0, dtype=np.int64)
    only_b = np.bitwise_count(maps[:, b] & ~maps[:, a]).sum(axis=0, dtype=np.int64)
    near.ravel()[at] = _may_be_similar(sizes[a], sizes[b], np.minimum(sizes[a] - only_a, sizes[b] - only_b))
    return near


def _may_be_similar(a_size, b_size, common):
    """Whether sets of these sizes are similar if they share ``common`` members (numbers, arrays or columns)."""
    part, whole = SIMILARITY
    return common * (part + whole) >= (a_size + b_size) * part


def _forest(w: np.ndarray, start: int, stop: int) -> tuple[np.ndarray, np.ndarray]:
    """Near pairs (as positions) that connect what all near pairs of the cell connect."""
    left, a, b = np.arange(start, stop), [], []
    while len(left):
        queue, left = [left[0]], left[1:]
        while queue and len(left):
            at = queue.pop()
            near = _near(w, at, left)
            if near.any():
                new, left = left[near], left[~near]
                a.append(np.full(len(new), at))
                b.append(new)
                queue += list(new)
    return (np.concatenate(a), np.concatenate(b)) if a else (np.zeros(0, int), np.zeros(0, int))


def cell_pairs(cell: np.ndarray, label: np.ndarray, w: np.ndarray, every: bool) -> tuple[np.ndarray, np.ndarray, np.ndarray]:
    """Positions a, b of candidates with different labels, and whether they stand for more; rows are sorted by cell."""
    starts = np.flatnonzero(np.r_[True, cell[1:] != cell[:-1]])
    sizes = np.diff(np.r_[starts, len(cell)])
    end = np.repeat(starts + sizes, sizes)
    out, hits = [], []
    at = np.flatnonzero(np.repeat((sizes <= SMALL_CELL) & (sizes > 1), sizes))
    for step in range(1, SMALL_CELL):
        at = at[at + step < end[at]]
        if not len(at):
            break
        hit = at[_near(w, at, at + step) & (label[at] != label[at + step])]
        hits.append((hit, hit + step))
    forests = np.zeros(len(starts), bool)
    if hits:
        a, b = (np.concatenate(x) for x in zip(*hits, strict=True))
        of = np.searchsorted(starts, a, "right") - 1
        if not every:
            forests = np.bincount(of, minlength=len(starts)) > 2 * sizes
        alone = ~forests[of]
        out.append((a[alone], b[alone], np.zeros(alone.sum(), bool)))
    for k in np.flatnonzero(forests):
        a, b = _forest(w, starts[k], starts[k] + sizes[k])
        out.append((a, b, np.ones(len(a), bool)))
    for start, size in zip(starts[sizes > SMALL_CELL], sizes[sizes > SMALL_CELL], strict=True):
        stop = start + size
        if every:
            names, counts = np.unique(label[start:stop], return_counts=True)
            usual = names[counts.argmax()]
            for x in start + np.flatnonzero(label[start:stop] != usual):
                others = np.arange(start, stop)
                others = others[(label[others] != label[x]) & _near(w, x, others)]
                out.append((np.full(len(others), x), others, np.zeros(len(others), bool)))
            continue
        if size <= SQUARE_CELL:
            rows = np.arange(start, stop)
            a, b = np.nonzero(np.triu(_near(w, rows[:, None], rows[None, :]), 1))
            if len(a) <= 2 * size:
                out.append((a + start, b + start, np.zeros(len(a), bool)))
                continue
        a, b = _forest(w, start, stop)
        out.append((a, b, np.ones(len(a), bool)))
    return tuple(np.concatenate(x) for x in zip(*out, strict=True)) if out else (np.zeros(0, int), np.zeros(0, int), np.zeros(0, bool))


def candidates(vertices: DataFrame, every: bool = False) -> DataFrame:
    """a, b, more: pairs that meet on a grid; ``more`` where a forest stands for the pairs of a cell, which ``every`` forbids."""
    # one order in all cells, so that forests of one group in many grids share their roots and thus most pairs
    rows = gridded(vertices, wide=every).repartition("cell").sortWithinPartitions("cell", "v")
    schema = pa.schema([("a", pa.int64()), ("b", pa.int64()), ("more", pa.bool_())])

    def run(batches):
        held = None

        def found(columns: list[np.ndarray]) -> pa.RecordBatch:
            cell, v, label, *w = columns
            a, b, more = cell_pairs(cell, label, np.array(w).view(np.uint64), every)
            return pa.RecordBatch.from_arrays([pa.array(v[a]), pa.array(v[b]), pa.array(more)], schema=schema)

        for batch in batches:
            new = [c.to_numpy() for c in batch.columns]
            held = new if held is None else [np.r_[x, y] for x, y in zip(held, new, strict=True)]
            if len(held[0]) and (cut := int(np.searchsorted(held[0], held[0][-1]))):
                yield found([x[:cut] for x in held])
                held = [x[cut:] for x in held]
        if held is not None and len(held[0]):
            yield found(held)

    pairs = rows.mapInArrow(run, "a long, b long, more boolean")
    return pairs.groupBy(F.least("a", "b").alias("a"), F.greatest("a", "b").alias("b")).agg(F.max("more").alias("more"))


def plausible(pairs: DataFrame, vertices: DataFrame) -> DataFrame:
    """a, b: the pairs whose sizes, bitmaps and 256 bits do not rule the similarity out."""
    carried = ["size", *_WORDS, *_MAPS]
    for end in ("a", "b"):
        pairs = pairs.join(vertices.select(F.col("v").alias(end), *(F.col(c).alias(f"{end}_{c}") for c in carried)), end)

    def only(x: str, y: str):
        return sum((F.bit_count(F.col(f"{x}_{m}").bitwiseAND(F.bitwise_not(f"{y}_{m}"))) for m in _MAPS), F.lit(0))

    apart = sum((F.bit_count(F.col(f"a_{w}").bitwiseXOR(F.col(f"b_{w}"))) for w in _WORDS), F.lit(0))
    common = F.least(F.col("a_size") - only("a", "b"), F.col("b_size") - only("b", "a"))
    return pairs.where((apart <= WIDE_RADIUS) & _may_be_similar(F.col("a_size"), F.col("b_size"), common)).select("a", "b")


def checked(pairs: DataFrame, vertices: DataFrame, docs: DataFrame, id_col: str, text_col: str) -> DataFrame:
    """a, b: the pairs whose texts are similar. ``pairs`` holds plausible ones and is a written table."""
    ends = pairs.select(F.col("a").alias("v")).union(pairs.select("b")).distinct()
    places = written(ends.join(vertices.select("v", "place"), "v"), "near-places")
    texts = docs.select(F.xxhash64(id_col, text_col).alias("place"), F.col(text_col).alias("text"))
    # texts without a partner stay where they lie
    texts = with_mark(texts, marks(places, "place"), "place").where("marked").join(places, "place").dropDuplicates(["v"])
    sets = arrow_map(texts, ["v", "text"], "v long, shingles binary", lambda v, text: {"v": v, "shingles": [shingles(t).tobytes() for t in text]})
    sets = written(sets, "near-sets-of-pairs")
    both = pairs.join(sets.select(F.col("v").alias("a"), F.col("shingles").alias("s")), "a").join(sets.select(F.col("v").alias("b"), F.col("shingles").alias("t")), "b")

    def work(a: list, b: list, s: list, t: list) -> dict[str, list]:
        ok = [similar(np.frombuffer(x, np.uint64), np.frombuffer(y, np.uint64)) for x, y in zip(s, t, strict=True)]
        return {"a": [x for x, k in zip(a, ok, strict=True) if k], "b": [x for x, k in zip(b, ok, strict=True) if k]}

    return written(arrow_map(both, ["a", "b", "s", "t"], "a long, b long", work), "near-edges")


def stars(a: np.ndarray, b: np.ndarray) -> tuple[np.ndarray, np.ndarray]:
    """Edges between every vertex and the smallest one that these edges connect it with."""
    v, at = np.unique(np.r_[a, b], return_inverse=True)
    x, y = at[: len(a)], at[len(a) :]
    label = np.arange(len(v))
    while len(x):
        np.minimum.at(label, np.maximum(x, y), np.minimum(x, y))  # both ends are roots
        while (label[label] != label).any():
            label = label[label]
        x, y = label[x], label[y]
        x, y = x[x != y], y[x != y]
    own = label == np.arange(len(v))
    return v[label[~own]], v[~own]


def spanning(edges: DataFrame) -> DataFrame:
    """a, b: edges that connect what those of a written table connect, fewer than its vertices for each ``FOREST_EDGES`` of them."""
    schema = pa.schema([("a", pa.int64()), ("b", pa.int64())])

    def run(batches):
        held = [[c.to_numpy() for c in batch.columns] for batch in batches]
        if held:
            yield pa.RecordBatch.from_arrays([pa.array(x) for x in stars(*(np.concatenate(c) for c in zip(*held, strict=True)))], schema=schema)

    return edges.select("a", "b").coalesce(max(1, -(-edges.count() // FOREST_EDGES))).mapInArrow(run, "a long, b long")


def classes(docs: DataFrame, id_col: str = "doc_id", text_col: str = "text") -> DataFrame:
    """doc_id, component_id (smallest id reachable) of every row."""
    rows = written(ledger(docs, id_col, text_col), "near-ledger")
    sets = rows.groupBy("v").agg(F.min("doc_id").alias("first_id"), F.count(F.lit(1)).alias("n"), *(F.min(c).alias(c) for c in ("place", "size", *_WORDS, *_MAPS)))
    sets = written(sets.withColumn("label", F.col("v")), "near-sets")
    met = written(candidates(sets), "near-pairs")
    edges = checked(written(plausible(met.select("a", "b"), sets), "near-plausible"), sets, docs, id_col, text_col)
    labels = components(spanning(edges))
    crowd = met.where("more").select(F.col("a").alias("v")).union(met.where("more").select("b")).distinct()
    if crowd.limit(1).count():
        met_again = sets.drop("label").join(crowd, "v").join(labels, "v", "left").withColumn("label", F.coalesce("label", "v"))
        rest = written(candidates(met_again, every=True).join(met, ["a", "b"], "left_anti"), "near-rest")
        more = checked(rest.select("a", "b"), sets, docs, id_col, text_col)  # the cells have ruled out what is not plausible
        if more.limit(1).count():
            labels = components(spanning(edges.union(more)))
    of = named(sets, labels)
    total = of.agg(F.sum("n")).first()[0] or 0
    return join_by_key(rows, of, "v", "n", total).select("doc_id", "component_id")


def representatives(docs: DataFrame, id_col: str = "doc_id", text_col: str = "text") -> DataFrame:
    """The input rows, all columns, of one document per component: that with the smallest id."""
    keep = classes(docs, id_col, text_col).where(F.col("doc_id").eqNullSafe(F.col("component_id"))).select(F.col("doc_id").alias("_stay")).distinct()
    # one plan at every size: the ids that stay grow with the input, so they are never broadcast
    return docs.join(keep.hint("merge"), docs[id_col].eqNullSafe(keep["_stay"]), "left_semi")
