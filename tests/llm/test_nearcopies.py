"""Near-dedup by shingle similarity against brute force."""

import random

import numpy as np
from pyspark.sql import functions as F

from silofd.llm import nearcopies


def brute_sets(text):
    w = (text or "").lower().split()
    return frozenset(" ".join(w[i : i + 5]) for i in range(len(w) - 4)) if len(w) > 5 else frozenset([" ".join(w)] if w else [])


def brute_stays(rows):
    """Ids that stay: the smallest of each component of the pairs with similarity 0.8 or more."""
    sets = [brute_sets(t) for _, t in rows]
    label = list(range(len(rows)))
    for i, a in enumerate(sets):
        for j in range(i):
            b = sets[j]
            if label[i] != label[j] and 5 * len(a & b) >= 4 * len(a | b):
                old, new = label[i], label[j]
                label = [new if x == old else x for x in label]
    best = {}
    for (i, _), k in zip(rows, label, strict=True):
        best.setdefault(k, []).append(i)
    return {min((i for i in ids if i is not None), default=None) for ids in best.values()}


def edited(rnd, words, n):
    words = list(words)
    for at in rnd.sample(range(len(words)), n):
        words[at] = f"new{rnd.getrandbits(40)}"
    return words


def check(spark, rows):
    df = spark.createDataFrame(rows, "doc_id long, text string").withColumns({"v": F.lit("clash"), "label": F.lit("clash"), "place": F.lit("clash")})
    stay = nearcopies.representatives(df)
    assert stay.columns == df.columns
    assert {r["doc_id"] for r in stay.collect()} == brute_stays(rows)


def test_near_copies_are_brute_force(spark):
    rnd = random.Random(3)
    rows = [(9001, None), (9000, ""), (9002, "a"), (9002, "a"), (None, "lone words"), (9005, "A b\tc"), (9004, "a B c")]
    for i in range(60):
        words = [f"w{rnd.getrandbits(20)}" for _ in range(rnd.randint(60, 400))]
        rows.append((10 * i + 5, " ".join(words)))
        for k in range(3):
            words = edited(rnd, words, max(1, len(words) // rnd.choice([30, 60, 120])))  # similarity on both sides of 0.8
            rows.append((10 * i + 4 - k, " ".join(words)))
    check(spark, rows)
    assert nearcopies.classes(spark.createDataFrame([], "doc_id long, text string")).count() == 0


def test_large_group_and_its_rim(spark):
    rnd = random.Random(4)
    core = [f"w{rnd.getrandbits(20)}" for _ in range(120)]
    rows = [(i + 1, " ".join(edited(rnd, core, 1))) for i in range(150)]
    rows += [(1000 + i, " ".join(edited(rnd, core, 1 + i % 4))) for i in range(60)]  # near to some members only, or to none
    check(spark, rows)


def test_labelling_gets_forests(spark, monkeypatch):
    """Before, it got an edge for every pair of a group that some grid brought together."""
    rnd = random.Random(7)
    core = [f"w{rnd.getrandbits(20)}" for _ in range(400)]
    rows = [(i + 1, " ".join(edited(rnd, core, 1))) for i in range(120)]
    given, label = [], nearcopies.components
    monkeypatch.setattr(nearcopies, "components", lambda edges: (given.append(edges.count()), label(edges))[1])
    check(spark, rows)
    assert given and max(given) <= len(rows) - 1


def test_stars_connect_what_edges_connect(spark, monkeypatch):
    rng = np.random.RandomState(8)
    v = np.unique(rng.randint(-(2**62), 2**62, 400))
    assert len(v) == 400
    pairs = [rng.permutation(v[[20 * k + x, 20 * k + y]]).tolist() for k in range(20) for x in range(20) for y in range(x) if rng.rand() < 0.3] + [[int(v[7])] * 2]

    def joined(edges):
        of = {int(x): int(x) for x in v}
        for x, y in edges:
            old, new = max(of[x], of[y]), min(of[x], of[y])
            of = {k: new if z == old else z for k, z in of.items()}
        return of

    monkeypatch.setattr(nearcopies, "FOREST_EDGES", 300)
    for tasks in (1, 4):
        found = [tuple(r) for r in nearcopies.spanning(spark.createDataFrame(pairs, "a long, b long").repartition(tasks)).collect()]
        assert joined(found) == joined(pairs) and len(found) <= tasks * (len(v) - 20)
    assert nearcopies.spanning(spark.createDataFrame([], "a long, b long")).count() == 0


def test_pipeline_stage_drops_near_copies(spark):
    """Similarity 0.8 to 0.9: more than three bits of 64 apart."""
    import corpus_pipeline

    rnd = random.Random(5)
    rows = []
    for i in range(20):
        words = [f"w{rnd.getrandbits(20)}" for _ in range(300)]
        rows += [(2 * i, " ".join(words)), (2 * i + 1, " ".join(edited(rnd, words, 5)))]
    docs = spark.createDataFrame(rows, "doc_id long, text string")
    assert sorted(r["doc_id"] for r in corpus_pipeline.drop_near_copies(spark, docs, "").collect()) == [2 * i for i in range(20)]


def test_no_similar_pair_is_ruled_out_by_sizes_and_bitmaps():
    rng = np.random.RandomState(5)
    ruled_out = 0
    for n in (1, 2, 9, 40, 300, 3000):
        for share in (0.0, 0.5, 0.8, 0.88, 0.9, 0.95, 1.0):
            a = np.unique(rng.randint(0, 2**63, n).astype(np.uint64))
            b = np.unique(np.r_[a[: int(share * len(a))], rng.randint(0, 2**63, n - int(share * n)).astype(np.uint64)])
            columns = np.zeros((nearcopies.LANES + 1 + nearcopies.MAP_WORDS, 2), np.uint64)  # lanes alike: only sizes and bitmaps decide
            columns[nearcopies.LANES] = len(a), len(b)
            columns[nearcopies.LANES + 1 :] = np.array([nearcopies.bitmap(a), nearcopies.bitmap(b)]).T
            kept = bool(nearcopies._near(columns, 0, np.array([1]))[0])
            assert kept or not nearcopies.similar(a, b)
            ruled_out += not kept
    assert ruled_out > 10


def test_small_dense_cell_gives_a_forest():
    w = np.zeros((2, 12), np.uint64)
    w[:, 10:] = np.uint64(2**64 - 1)  # two far from the ten, near to each other
    a, b, more = nearcopies.cell_pairs(np.zeros(12, np.int32), np.arange(12), w, False)
    assert len(a) == 10 and more.all()
    joined = {k: k for k in range(12)}
    for x, y in zip(a, b, strict=True):
        old, new = joined[int(y)], joined[int(x)]
        joined = {k: new if v == old else v for k, v in joined.items()}
    assert len({joined[k] for k in range(10)}) == 1 and len(set(joined.values())) == 2


def test_cells_rule_pairs_out_by_folded_bitmaps(spark):
    """128 bits alike and sets of one size: before, such pairs left their cells whatever the rest said."""
    rng = np.random.RandomState(6)
    base = np.unique(rng.randint(0, 2**63, 80).astype(np.uint64))
    sets = [base, np.r_[base[:-4], rng.randint(0, 2**63, 4).astype(np.uint64)], np.r_[base[:20], rng.randint(0, 2**63, len(base) - 20).astype(np.uint64)]]
    assert nearcopies.similar(sets[0], np.sort(sets[1])) and not nearcopies.similar(sets[0], np.sort(sets[2]))
    words = nearcopies._WORDS + nearcopies._MAPS
    rows = [(k, k, len(x), *[7] * nearcopies.LANES, *nearcopies.bitmap(x).view(np.int64).tolist()) for k, x in enumerate(sets)]
    vertices = spark.createDataFrame(rows, "v long, label long, size long, " + ", ".join(f"{w} long" for w in words))
    assert {(r["a"], r["b"]) for r in nearcopies.candidates(vertices).collect()} == {(0, 1)} == {(r["a"], r["b"]) for r in nearcopies.candidates(vertices, every=True).collect()}
