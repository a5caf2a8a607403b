"""Exact and near dedup against brute force."""

import hashlib
import random
import re

import numpy as np
import pytest
import xxhash
from pyspark.sql import functions as F

from silofd.llm import exactdedup, simhash

ROWS = [(5, "a b"), (3, "ab"), (9, " a\tb "), (1, None), (2, ""), (4, " \n"), (7, "é"), (8, "É"), (None, "ab"), (11, "z"), (11, "z"), (12, "a\u00a0b"), (13, "x " * 50000)]


def brute_exact(rows):
    groups = {}
    for i, t in rows:
        groups.setdefault(re.sub(r"[\x20\x09-\x0D]", "", t or ""), []).append((-len(t or ""), i is None, i))
    out = []
    for i, t in rows:
        plain = re.sub(r"[\x20\x09-\x0D]", "", t or "")
        keep = min(groups[plain], key=lambda x: (x[0], x[1], x[2] or 0))[2]
        out.append((i, keep, len(groups[plain]), i == keep, hashlib.sha256(plain.encode()).hexdigest()))
    return sorted(map(str, out))


def test_exact(spark):
    df = spark.createDataFrame(ROWS, "doc_id long, text string").withColumns({"digest": F.lit(1), "keep_id": F.lit(2)})
    got = exactdedup.dedup(df).select("doc_id", "keep_id", "group_size", "kept", F.lower(F.hex("digest")).alias("h")).collect()
    assert sorted(str(tuple(r)) for r in got) == brute_exact(ROWS)
    stay = exactdedup.without_copies(df)
    assert stay.columns == df.columns
    assert sorted(r["doc_id"] for r in stay.collect()) == [4, 7, 8, 9, 11, 11, 12, 13]


def test_exact_empty(spark):
    df = spark.createDataFrame([], "doc_id long, text string")
    assert exactdedup.dedup(df).count() == 0 and exactdedup.without_copies(df).count() == 0


def verdicts(op):
    rows = op.classes().select("doc_id", "keep_id", "group_size", F.col("doc_id").eqNullSafe(F.col("keep_id")).alias("kept"), F.lower(F.hex("digest")).alias("h")).collect()
    return sorted(str(tuple(r)) for r in rows)


def test_exact_state_grows_over_batches_and_restarts(spark, monkeypatch):
    monkeypatch.setattr(exactdedup, "COMPACT_EVERY", 2)
    rnd = random.Random(2)
    rows = [(i, rnd.choice(["a", "b ", " b", "c c", None]) if i % 2 else f"t{i % 7}") for i in range(80)]
    op = exactdedup.StreamingDedup(spark)
    for at in range(0, 80, 30):
        op.add(spark.createDataFrame(rows[at : at + 30], "doc_id long, text string"))
        op.resume()  # nothing new: no change
    again = exactdedup.StreamingDedup(spark, op.home)
    assert again._numbers("compacted") and verdicts(again) == brute_exact(rows)
    # each locator leads to a text with its digest
    found = {r["digest"]: bytes(r["plain"]) for r in again.located().collect()}
    assert {hashlib.sha256(v).digest() for v in found.values()} == {bytes(k) for k in found} == {hashlib.sha256(exactdedup.normalised(t)).digest() for _, t in rows}


def collides(spark, home=None):
    """An operator whose digest is the first two bytes."""
    return exactdedup.StreamingDedup(spark, home, digest=lambda plain: plain[:2])


def test_full_bytes_are_compared_within_a_batch(spark):
    op = collides(spark)
    with pytest.raises(exactdedup.DigestCollision, match=b"ab".hex()):
        op.add(spark.createDataFrame([(1, "abc"), (2, "abd"), (3, "x")], "doc_id long, text string"))
    assert op.state().count() == 0  # nothing of the batch is used
    with pytest.raises(exactdedup.DigestCollision):
        op.resume()


def test_full_bytes_are_compared_with_earlier_batches(spark):
    op = collides(spark)
    op.add(spark.createDataFrame([(1, "ab c"), (2, "x"), (3, "yz")], "doc_id long, text string"))
    op.add(spark.createDataFrame([(4, "abc"), (5, "y z"), (6, "q")], "doc_id long, text string"))  # equal bytes: no collision
    before = verdicts(op)
    again = collides(spark, op.home)
    with pytest.raises(exactdedup.DigestCollision, match=b"ab".hex()):
        again.add(spark.createDataFrame([(7, "abd")], "doc_id long, text string"))
    assert len(before) == 6 and {r["digest"]: r["group_size"] for r in again.groups().collect()} == {b"ab": 2, b"x": 1, b"yz": 2, b"q": 1}


def test_hot_digest_is_not_one_task(spark):
    df = spark.range(9000).select(F.col("id").alias("doc_id"), F.when(F.col("id") % 3 == 0, F.lit("copy")).otherwise(F.col("id").cast("string")).alias("text"))
    got = exactdedup.dedup(df)
    assert "BroadcastHashJoin" in got._jdf.queryExecution().toString()
    assert got.where("group_size = 3000 AND keep_id = 0").count() == 3000 and got.where("kept").count() == 6001


def brute_fingerprint(text):
    w = re.findall(r"[^\x20\x09-\x0D]+", re.sub("[A-Z]", lambda m: m[0].lower(), text or ""))
    s = [" ".join(w[i : i + 3]) for i in range(len(w) - 2)] if len(w) >= 3 else [" ".join(w)] if w else []
    h = [xxhash.xxh64_intdigest(x.encode(), seed=42) for x in s]
    return sum(1 << b for b in range(64) if 2 * sum(x >> b & 1 for x in h) > len(h))


def brute_components(fps):
    parent = list(range(len(fps)))

    def find(x):
        while parent[x] != x:
            x = parent[x]
        return x

    for i in range(len(fps)):
        for j in range(i):
            if (fps[i] ^ fps[j]).bit_count() <= 3:
                a, b = find(i), find(j)
                parent[max(a, b)] = min(a, b)
    return [find(i) for i in range(len(fps))]


def test_fingerprints():
    texts = [None, "", " \t", "One", "one two", "A b C", "a b c a b c a b c", "é É ß " * 400, "x y z w " * 300]
    assert [simhash.fingerprint(t) for t in texts] == [brute_fingerprint(t) for t in texts]


@pytest.mark.parametrize("block_rows", [2048, 4])
def test_links_reach_every_component(spark, block_rows):
    rnd = random.Random(block_rows)
    fps = [0, 1, 7, 15, (1 << 64) - 1, 1 << 63]
    for _ in range(25):
        x = rnd.getrandbits(64)
        fps.append(x)
        for _ in range(rnd.randrange(12)):
            x ^= sum(1 << b for b in rnd.sample(range(64), rnd.randrange(6)))
            fps.append(x)
    core = rnd.getrandbits(64)
    fps += [core ^ (1 << b) for b in range(40)]
    fps = sorted(set(fps))
    df = spark.createDataFrame([(x,) for x in np.array(fps, np.uint64).view(np.int64).tolist()], "fp long")
    pairs = [tuple(r) for r in simhash.links(df, block_rows=block_rows).collect()]
    assert all(((a ^ b) & (2**64 - 1)).bit_count() <= 2 * 64 for a, b in pairs)
    label = {r["v"]: r["label"] for r in simhash.components(simhash.links(df, block_rows=block_rows)).collect()}
    signed = np.array(fps, np.uint64).view(np.int64).tolist()
    mine = [label.get(s, s) for s in signed]
    true = brute_components(fps)
    assert len({(m, t) for m, t in zip(mine, true, strict=True)}) == len(set(mine)) == len(set(true))


def test_simhash_classes(spark, sf):
    docs = spark.read.parquet(f"{sf}/documents.parquet").select("doc_id", "text").limit(150)
    extra = spark.createDataFrame([(9001, None), (9000, ""), (9002, "a"), (9002, "a"), (None, "lone words")], "doc_id long, text string")
    rows = [tuple(r) for r in docs.union(extra).collect()]
    df = spark.createDataFrame(rows, "doc_id long, text string").withColumns({"fp": F.lit("clash"), "label": F.lit("clash")})
    fps = [brute_fingerprint(t) for _, t in rows]
    comp = brute_components(fps)
    smallest = {}
    for (i, _), c in zip(rows, comp, strict=True):
        if i is not None:
            smallest[c] = min(i, smallest.get(c, i))
    expect = sorted(str((i, f, smallest.get(c))) for (i, _), f, c in zip(rows, fps, comp, strict=True))
    got = simhash.classes(df).collect()
    assert sorted(str((r["doc_id"], r["fp"] & (2**64 - 1), r["component_id"])) for r in got) == expect
    stay = simhash.representatives(df)
    assert stay.columns == df.columns and {r["doc_id"] for r in stay.collect()} == {*smallest.values(), None}
    assert simhash.classes(df.limit(0)).count() == 0
