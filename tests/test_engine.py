"""Worked examples, random tables against definitions, secure against plain."""

import random

import pytest
from pyspark.sql import functions as F

from silofd import workloads
from silofd.functions.attrs import FD, expand, minimal
from silofd.functions.tokens import canonical
from silofd.operators import overlap as ov
from silofd.operators import partitions as pt
from silofd.plans import baselines, discover
from silofd.plans.lattice import Lattice
from silofd.sources.silos import SILO, SiloedRelation, align, by_hash, chunk, full_copy


def random_relation(spark, seed):
    rnd = random.Random(seed)
    c, n, m = rnd.randint(3, 4), rnd.randint(0, 40), rnd.randint(1, 4)
    nulls = rnd.choice([0, 0.2])
    rows = [tuple(None if rnd.random() < nulls else rnd.randint(1, 3) for _ in range(c)) + (rnd.randrange(m),) for _ in range(n)]
    names = list("abcdef")[:c]
    df = spark.createDataFrame(rows, ", ".join(f"{x} int" for x in names) + ", silo int")
    return rows, SiloedRelation(df, tuple(names), m)


def by_definition(rows, c):
    def holds(a, b):
        seen = {}
        return all(seen.setdefault(tuple(r[i] for i in range(c) if a >> i & 1), r[b]) == r[b] for r in rows)

    return minimal(FD(b, a) for a in range(1, 1 << c) for b in range(c) if not a >> b & 1 and holds(a, b))


@pytest.mark.parametrize("seed", range(4))
def test_random_tables(spark, seed):
    rows, r = random_relation(spark, seed)
    c = len(r.columns)
    union = discover.discover_union(r).fds
    assert union == by_definition(rows, c)
    own = discover.local_fds(r)
    assert all(own[i] == by_definition([x for x in rows if x[-1] == i], c) for i in range(r.m))
    congenial = discover.discover_congenial(r).fds
    assert congenial == discover.congenial_from_local(own, c)
    assert expand(union, c) <= expand(congenial, c) == baselines.intersected_local(r)
    assert discover.discover_guided(r)[0].fds == union == discover.discover_union(r, order="depth").fds


def test_overlap_counters_agree(spark):
    _, r = random_relation(spark, 2)
    masks = list(range(1, 1 << len(r.columns)))
    tokens = discover.values_of(r, masks).withColumnRenamed("value", "token")
    found = [{x["mask"]: int(x["overlap"]) for x in f.collect()} for f in (ov.overlap_naive(r, masks), ov.overlap_linear(tokens, r.m), ov.overlap_closed(tokens), ov.overlap_from_presence(pt.level_presence(r, masks)))]
    assert found[0] == found[1] == found[2] == found[3]


def test_worked_example(spark, sf):
    r = workloads.employees(spark)
    got = {x["attrs"]: (x["local_err"], x["overlap"], x["err"]) for x in workloads.named_sets(ov.global_error(r, list(range(1, 64))), workloads.EMPLOYEE_COLUMNS).collect()}
    assert got["edu"] == (3, 3, 6) and got["edu,edu_num"] == (3, 3, 6)
    assert got["ethnicity"] == (6, 2, 8) and got["ethnicity,income"] == (6, 0, 6)
    assert got["marital,occupation"] == (0, 2, 2) and got["marital,occupation,income"] == (0, 1, 1)
    u, c = discover.discover_union(r), discover.discover_congenial(r)
    assert (len(u.fds), u.tested, len(c.fds), c.tested) == (12, 137, 16, 107)
    assert [len(f) for f in discover.local_fds(r).values()] == [12, 22]
    rule = FD(5, 0b001100)
    assert rule in c.fds and rule not in expand(u.fds, 6)


def test_counter_example(spark, sf):
    sets = spark.createDataFrame([(i, x) for i, s in ((1, "abc"), (2, "abd"), (3, "bd")) for x in s], "set_id int, elem string")
    assert ov.overlap_of_sets(sets, 3).first()[0] == 4
    held = {}
    for r in workloads.load(spark, sf, "orders").collect():
        held.setdefault(r["o_custkey"], set()).add(r["o_orderstatus"])
    assert workloads.fig4_overlap(spark, sf).first()[0] == sum(len(k) - 1 for k in held.values())


def test_balance_set(spark, sf):
    r = workloads.balance_relation(spark)
    u, c = discover.discover_union(r), discover.discover_congenial(r)
    assert (u.tested, len(u.fds), len(c.fds), u.ledger.n_values) == (75, 1, 1, 4516)
    # every order once: the thirds of 1500 keys hold 500 of the 625 rows each
    assert tuple(workloads.balance_m3_counts(spark, sf).first())[:3] == (75, 1, 1)


def test_fixed_examples_run_on_given_tables(spark, sf):
    r = workloads.accounts(spark, sf)
    n = [workloads.load(spark, sf, t).count() for t in ("customer", "supplier")]
    assert list(pt.local_rows(r).values()) == n
    errors = {x["attrs"]: (x["local_err"], x["overlap"], x["err"]) for x in workloads.fig1_errors(spark, sf).collect()}
    assert errors["kind"] == (sum(n) - 2, 0, sum(n) - 2) and len(errors) == 63
    union, congenial, false = ({tuple(x) for x in f(spark, sf).collect()} for f in (workloads.fig1_union_fds, workloads.fig1_congenial_fds, workloads.fig1_false_positives))
    assert ("nation", "region") in union & congenial and ("nation", "kind") in congenial & false - union
    edges = {(x["lhs"], x["rhs"]): (x["n_lhs"], x["n_both"]) for x in workloads.lattice_edges_5(spark, sf).collect()}
    assert len(edges) == 75 and edges["c_custkey", "c_name"] == (n[0], n[0])
    beside = workloads.lattice_edges_udtf(spark, sf).collect()
    assert {k: sum(1 for x in beside if x["n"] == k) for k in (2, 3, 4)} == {k: len(Lattice(k, 2).all_edges()) for k in (2, 3, 4)}
    assert sum(x["n_customers"] for x in beside if (x["lhs_mask"], x["rhs"]) == (1, 1)) == n[0]


def test_secure_equals_plain(spark):
    r = workloads.employees(spark).select("edu", "edu_num", "ethnicity")
    plain = discover.discover_union(r)
    secure = discover.discover_union(r, "secure")
    assert secure.fds == plain.fds and secure.tested == plain.tested
    assert discover.discover_congenial(r, "secure").fds == discover.discover_congenial(r).fds
    led = secure.ledger
    assert led.modexp == led.n_values * 14 + led.n_edges * (3 * 3 + 12)
    assert led.elements == led.n_values * 7 + led.n_edges * (2 * 3 + 5)


def test_baselines_agree(spark):
    r = full_copy(workloads.balance(spark).limit(50), 2, workloads.BALANCE_COLUMNS).select("lw", "ld", "class")
    u = discover.discover_union(r).fds
    assert baselines.by_intersections(r).fds == u == baselines.centralised(r)
    assert baselines.by_sql_counts(r).fds == u == baselines.by_sql_counts(r, pad=True).fds


def test_union_does_not_depend_on_silos(spark, sf):
    df, cols = workloads.load(spark, sf, "supplier"), workloads.RELATIONS["supplier"][1]
    expect = discover.discover_local(df, cols)
    for r in (chunk(df, 3, ["s_suppkey"]), chunk(df, 4, ["s_suppkey"], 3), by_hash(df, 3, ["s_suppkey"]), full_copy(df, 3)):
        assert discover.discover_union(r).fds == expect


@pytest.mark.parametrize("n,m", [(0, 3), (2, 3), (10, 3), (11, 4)])
def test_chunks_are_ntiles(spark, n, m):
    r = chunk(spark.range(n).select(F.col("id").cast("long").alias("k")), m, ["k"])
    sizes = pt.local_rows(r)
    assert list(sizes.values()) == [n // m + (i < n % m) for i in range(m)]
    got = [x[SILO] for x in r.df.orderBy("k").collect()]
    assert got == sorted(got)


def test_chunks_of_many_wide_rows(spark):
    """No row is lost, sizes are those of ntile, and the same rows lie in the same silo every time."""
    n, m = 200_001, 4
    df = spark.range(n).select(F.pmod(F.col("id") * 7919, F.lit(n)).alias("k"), F.concat(F.lit("x" * 200), F.col("id")).alias("pad"), (F.col("id") % 7).alias("v"))
    before = spark.conf.get("spark.sql.shuffle.partitions")
    try:
        found = []
        for width in ("4", "64"):
            spark.conf.set("spark.sql.shuffle.partitions", width)
            r = chunk(df, m, ["k"])
            assert list(pt.local_rows(r).values()) == [n // m + (i < n % m) for i in range(m)]
            found.append(r.df.groupBy(SILO).agg(F.sum("k").alias("k"), F.min("k").alias("lo"), F.max("k").alias("hi"), F.bit_xor(F.xxhash64("pad", "v")).alias("x")).orderBy(SILO).collect())
        assert found[0] == found[1]
        assert [(r["lo"], r["hi"]) for r in found[0]] == [(0, 50000), (50001, 100000), (100001, 150000), (150001, 200000)]
    finally:
        spark.conf.set("spark.sql.shuffle.partitions", before)


def test_chunks_of_equal_keys_are_repeatable(spark):
    df = spark.range(30_000).select(F.lit(1).alias("k"), F.col("id").alias("v"))
    one, two = ([tuple(x) for x in chunk(df, 3, ["k"]).df.groupBy(SILO).agg(F.sum("v"), F.count("v")).orderBy(SILO).collect()] for _ in range(2))
    assert one == two and [x[2] for x in one] == [10_000] * 3


def test_given_tables_are_split_whole(spark):
    big = "/root/testdata/sf0.1"
    for name in ("orders", "events", "documents"):
        df = workloads.frame(spark, big, name)
        n = df.count()
        assert list(pt.local_rows(workloads.chunked(spark, big, name)).values()) == [n // 3 + (i < n % 3) for i in range(3)]


def test_align_checks_schemas(spark):
    a, b = spark.createDataFrame([(1, "x")], "k int, v string"), spark.createDataFrame([("y", 2)], "v string, k int")
    r = align({0: a, 1: b})
    assert r.m == 2 and r.df.count() == 2
    with pytest.raises(ValueError):
        align({0: a, 1: spark.createDataFrame([(1, 2)], "k int, v int")})


def test_canonical_bytes_are_injective(spark):
    rows = [("a", "b"), ("ab", ""), ("", "ab"), (None, "ab"), ("ab", None), (None, None), ("a\x00", "b"), ("a", "\x00b")]
    df = spark.createDataFrame(rows, "x string, y string")
    assert df.select(canonical(df, ["x", "y"])).distinct().count() == len(rows)
    zero = spark.createDataFrame([(0.0,), (-0.0,), (float("nan"),), (float("nan"),), (None,)], "d double")
    assert zero.select(canonical(zero, ["d"])).distinct().count() == 3
    nested = spark.sql("SELECT map('a', 1, 'b', 2) AS m, array(1, null) AS l, struct(1 AS a, 'x' AS b) AS s UNION ALL SELECT map('b', 2, 'a', 1), array(1, null), struct(1, 'x')")
    assert nested.select(canonical(nested, ["m", "l", "s"])).distinct().count() == 1


def test_single_fd_checks_agree(spark):
    df = spark.createDataFrame([(1, None, 1), (1, None, 2), (2, "a", 2), (2, None, 2), (None, "b", 1), (None, "b", 1)], "a int, b string, c int")
    for lhs in (["a"], ["b"], ["a", "b"], ["c"]):
        for rhs in {"a", "b", "c"} - set(lhs):
            one = pt.holds_by_pairs(df, lhs, rhs)
            assert one == pt.holds_by_error(df, lhs, rhs) == pt.holds_by_extremes(df, lhs, [rhs])[rhs]
            assert one == (pt.violations(df, lhs, rhs).count() == 0)


def test_plans(spark, sf):
    r = chunk(workloads.load(spark, sf, "customer"), 3, ["c_custkey"], columns=workloads.RELATIONS["customer"][1])
    plan = pt.level_presence(r, [1, 2, 3])._jdf.queryExecution().toString()
    assert "CartesianProduct" not in plan
    assert not [x for x in plan.split("\n") if "Window" in x and "partition" in x.lower() and "SinglePartition" in x]
    pruned = pt.level_presence(SiloedRelation(workloads.load(spark, sf, "customer").select("c_nationkey", F.lit(0).alias(SILO)), ("c_nationkey",), 1), [1])._jdf.queryExecution().toString()
    assert "ReadSchema: struct<c_nationkey:int>" in pruned


def test_chain_budget(spark):
    from silofd.operators.mixing import ValueChain

    values = spark.createDataFrame([(0, 1, bytearray(b"a")), (0, 1, bytearray(b"b"))], "silo int, mask long, value binary")
    with pytest.raises(ValueError, match="budget"):
        ValueChain(workers=1, max_values=1).start("r").run_values(values)


def test_hop_is_repeatable(spark):
    from silofd.operators.mixing import ValueChain

    values = spark.createDataFrame([(0, 1, bytearray(b"a")), (1, 1, bytearray(b"a"))], "silo int, mask long, value binary")
    chain = ValueChain(workers=2, seed=b"s").start("r")
    tagged = values.select("silo", "mask", "value", F.encode(F.lit("t"), "UTF-8").alias("tag"), F.col("silo").cast("string").alias("source"))
    cts = chain.encrypt_column(tagged, ["silo", "mask"], "silo int, mask long, c1 binary, c2 binary")
    one, two = ([tuple(map(str, x)) for x in chain.hop_column(cts, chain.workers[0], ["silo", "mask"], "silo int, mask long, c1 binary, c2 binary").collect()] for _ in range(2))
    assert one == two and one[0][2:] != one[1][2:]


def test_stream_state_equals_batch(spark, sf):
    got = {x["attrs"]: x["n_classes"] for x in workloads.stream_fd_state_events(spark, sf).collect()}
    df = workloads.load(spark, sf, "events")
    assert got["user_id,event_type"] == df.select("user_id", "event_type").distinct().count()


def test_lattice_options():
    assert all(f.rhs == 1 for f in Lattice(4, rhs=(1,)).all_edges())
    assert max(f.lhs.bit_count() for f in Lattice(5, max_lhs=2).all_edges()) == 2


def counted_sets(monkeypatch):
    """The sets that jobs count from now on, with every relation taken for a large one."""
    asked, count = [], pt.histograms

    def spy(relation, masks, *rest):
        asked.extend(masks)
        return count(relation, masks, *rest)

    for module in (pt, discover):
        monkeypatch.setattr(module, "SMALL_ROWS", -1)
    for module in (ov, discover):
        monkeypatch.setattr(module, "histograms", spy)
    return asked


def test_sets_that_known_dependencies_determine_are_not_counted(spark, monkeypatch):
    rows, r = [(i, i % 4, i % 4 // 2, i % 3, f"t{i % 2}") for i in range(24)], None
    df = spark.createDataFrame(rows, "k int, a int, b int, c int, d string")
    for volume in (1, 2):
        r = chunk(df, 3, ["k"], volume)
        expect = {m: n for m, n in ((x["mask"], (x["local_err"], x["overlap"], x["err"])) for x in ov.global_error(r, list(range(1, 32))).collect())}
        fds, own = discover.discover_union(r).fds, discover.local_fds(r)
        with monkeypatch.context() as patch:
            asked = counted_sets(patch)
            assert {x["mask"]: (x["local_err"], x["overlap"], x["err"]) for x in ov.global_error(r, list(range(1, 32))).collect()} == expect
            assert len(asked) == len(set(asked)) and not [m for m in asked if m & 1 and m.bit_count() > 2]  # k is a key, which pairs tell
            assert discover.discover_union(r).fds == fds and discover.local_fds(r) == own


def test_a_row_of_several_silos_is_counted_once(spark):
    r = chunk(spark.createDataFrame([(i, i % 5) for i in range(40)], "k int, v int"), 8, ["k"], 3)
    once = SiloedRelation(r.df, r.columns, r.m)
    a, b = ({(x["mask"], x["present"]): x["n"] for x in pt.level_presence(x, [1, 2, 3]).collect()} for x in (r, once))
    assert a == b and "Generate" not in pt.level_presence(r, [1])._jdf.queryExecution().executedPlan().toString()


def test_long_texts_are_stored_as_digests(spark):
    texts = [None, "", "x" * 43, "x" * 44, "x" * 5000, "x" * 5000 + "y", "é" * 30, "x" * 44]
    r = chunk(spark.createDataFrame([(i, t) for i, t in enumerate(texts)], "k int, t string"), 2, ["k"], compact=True)
    got = [x["t"] for x in r.df.orderBy("k").collect()]
    assert got[:3] == texts[:3] and all(len(t) == 44 for t in got[3:])
    assert [[a == b for a in got] for b in got] == [[a == b for a in texts] for b in texts]


def test_counting_by_key_is_level_presence(spark):
    rows = []
    for i in range(240):
        x = [None, float("nan"), 0.0, -0.0, 1.5, -float("nan")][i % 6]
        rows.append((i % 50 if i % 7 else None, x, ["", None, "a", "x" * 44, "x" * 45][i % 5], i % 3 == 0, f"{i % 4}.50"))
    df = spark.createDataFrame(rows, "k int, x double, t string, b boolean, d string").withColumn("d", F.col("d").cast("decimal(9,2)"))
    df = df.withColumns({"f": F.col("x").cast("float"), "day": F.date_add(F.lit("2020-01-01"), F.col("k") % 5), "ts": F.timestamp_seconds(F.col("k") % 4)})
    held = lambda found: sorted(tuple(r) for r in found)
    for volume in (1, 2):
        r = chunk(df, 5, ["k"], volume)
        masks = [m for m in range(1, 256) if m & 1 and m.bit_count() <= 3]
        expect = held(pt.level_presence(r, masks).collect())
        assert pt.spread(r, 0, 3, 2) and not pt.spread(SiloedRelation(r.df.withColumn("d", F.array("d")), r.columns, r.m), 0, 3, 2)
        assert held(pt.keyed_presence(r, masks, pivot=0, tasks=3).collect()) == expect
        counted = pt.histograms(r, masks, lambda x, m, n: pt.keyed_presence(x, m, n, pivot=0, tasks=3, part=(0, 2)).unionByName(pt.keyed_presence(x, m, n, pivot=0, tasks=3, part=(1, 2))).groupBy("mask", "present").agg(F.sum("n").alias("n")), "present")
        assert held((m, p, n) for m, h in counted.items() for p, n in h.items()) == expect


def test_large_sets_of_one_attribute_share_a_shuffle(spark, monkeypatch):
    """Before, every such set was shuffled for itself: disk for as many rows as the relation has, a set."""
    df = spark.createDataFrame([(i // 2, i % 3, i % 4, i % 5) for i in range(60)], "k int, a int, b int, c int")
    r = chunk(df, 3, ["k"], columns=["k", "a", "b", "c"])
    expect, jobs, count = discover.discover_union(r).fds, [], pt.histograms
    for module in (pt, discover):
        monkeypatch.setattr(module, "SMALL_ROWS", -1)
    monkeypatch.setattr(discover, "histograms", lambda relation, masks, measure, of: (jobs.append((list(masks), measure)), count(relation, masks, measure, of))[1])
    assert discover.discover_union(r).fds == expect
    assert all(m.bit_count() == 1 for masks, measure in jobs if measure is pt.level_presence for m in masks)
    assert max(len([m for m in masks if m & 1]) for masks, measure in jobs if measure is not pt.level_presence) == 3
    monkeypatch.setattr(pt, "HOT_ROWS", 1)  # no task may hold a value's rows: counted as before
    jobs.clear()
    assert discover.discover_union(r).fds == expect and all(measure is pt.level_presence for _, measure in jobs)
    monkeypatch.setattr(pt, "HOT_ROWS", 60)
    monkeypatch.setattr(pt, "KEYED_ROWS", 16)  # several rounds
    assert discover.discover_union(r).fds == expect and any(measure.keywords["part"][1] == 4 for _, measure in jobs if measure is not pt.level_presence)


def test_keys_of_many_values_do_not_overflow():
    import numpy as np

    rng = np.random.RandomState(1)
    small = {i: rng.randint(0, 4, 300) for i in range(5)}
    of, bitmaps = rng.randint(0, 3, 300), np.array([1, 2, 4])
    wide = {i: c.astype(np.int64) * (1 << 28) for i, c in small.items()}
    a, b = (pt.set_presence(c, of, bitmaps, 31) for c in (small, wide))
    assert a[0].tolist() == b[0].tolist() and a[1].tolist() == b[1].tolist() and a[1].sum() == len(set(zip(*small.values(), strict=True)))
