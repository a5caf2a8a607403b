"""Readers and sinks, streams, measures, baselines, SQL surface."""

import pytest
from pyspark.sql import functions as F

from silofd import workloads
from silofd.functions.attrs import FD, expand
from silofd.functions.sql import register
from silofd.operators import overlap as ov
from silofd.operators import partitions as pt
from silofd.operators.groups import Group, power
from silofd.operators.mixing import SumChain, ValueChain
from silofd.plans import baselines, discover, ledger
from silofd.plans.lattice import Lattice
from silofd.sources import io
from silofd.sources.silos import SILO, SiloedRelation, by_hash, full_copy
from silofd.streaming.incremental import FDStream, WindowSilos, finished, session_violations


def test_silo_readers_and_sinks(spark, tmp_path):
    df = spark.createDataFrame([(i, f"v{i % 3}", i * 0.5) for i in range(20)], "k int, v string, x double")
    for kind in ("parquet", "orc", "csv", "json"):
        paths = {}
        for i in (0, 1):
            paths[i] = str(tmp_path / f"{kind}{i}")
            df.where(F.col("k") % 2 == i).write.format(kind).save(paths[i])
        r = io.read_silos(spark, paths, kind, schema="k int, v string, x double" if kind in ("csv", "json") else None)
        assert r.m == 2 and sorted(map(tuple, r.df.select("k", "v", "x").collect())) == sorted(map(tuple, df.collect()))
    with pytest.raises(ValueError):
        io.read_silos(spark, paths, "csv")
    found = discover.discover_union(r).frame()
    for run in ("a", "b"):
        io.save_fds(found, str(tmp_path / "fds"), run)
    assert io.load_fds(spark, str(tmp_path / "fds")).count() == 2 * found.count() and io.load_fds(spark, str(tmp_path / "fds"), "a").count() == found.count()
    io.save_report(found, str(tmp_path / "report"))
    assert spark.read.json(str(tmp_path / "report")).count() == found.count()


def test_secure_modes_pool_no_plaintext(spark, monkeypatch):
    """Neither secure union nor votes ask for the silo bitmaps of values; every aggregation over values has the silo in its key."""
    r = workloads.employees(spark).select("edu", "edu_num", "income")
    expect = discover.discover_union(r).fds, discover.discover_congenial(r).fds

    def pooled(*_, **__):
        raise AssertionError("values of several silos were pooled")

    monkeypatch.setattr(discover, "level_presence", pooled)
    assert discover.discover_union(r, "secure").fds == expect[0]
    assert discover.discover_congenial(r, "secure").fds == expect[1]
    assert discover.discover_guided(r, "secure")[0].fds == expect[0]
    for frame in (pt.local_counts(r, [1, 3, 7]), pt.values_of(r, [1, 3, 7])):
        for line in frame._jdf.queryExecution().executedPlan().toString().split("\n"):
            if "HashAggregate(keys=[" in line or "SortAggregate(key=[" in line:
                assert "silo#" in line


def test_local_counts_are_those_of_the_bitmap(spark):
    r = workloads.employees(spark)
    masks = list(range(1, 64))
    a, b = discover.Measures(r), discover.LocalMeasures(r)
    a.need(masks), b.need(masks)
    assert all(a.local_classes(m, i) == b.local_classes(m, i) for m in masks for i in (0, 1))
    with pytest.raises(ValueError):
        b.overlap(3)
    assert pt.rows_add_up(r, r.df)


def test_intersections_are_taken_on_sets(spark):
    sets = {0: "abc", 1: "abd", 2: "bdx"}
    df = spark.createDataFrame([(i, x) for i, s in sets.items() for x in s], "silo int, v string")
    got = {r["parties"]: r["size"] for r in ov.intersections(SiloedRelation(df, ("v",), 3), [1]).collect()}
    assert got == {0b011: 2, 0b101: 1, 0b110: 2, 0b111: 1}
    with pytest.raises(ValueError, match="intersections"):
        ov.intersections(full_copy(df.select("v"), 17), [1])


def test_padding_fills_every_silo_to_the_size_of_all(spark):
    df = spark.createDataFrame([(i, i % 2, i % 3) for i in range(9)], "a int, b int, c int")
    r = SiloedRelation(df.withColumn(SILO, F.when(F.col("a") < 6, 0).when(F.col("a") < 8, 1).otherwise(2)), ("a", "b", "c"), 3)
    found = baselines.by_sql_counts(r, pad=True)
    assert found.fds == discover.discover_union(r).fds and found.ledger.n_values == found.tested * 9 * 3
    assert baselines.by_sql_counts(r).ledger.n_values == found.tested * 9
    assert not [t for t in spark.catalog.listTables() if t.name.startswith("silofd_union")]


def test_bytes_seen_are_bytes_modelled(spark):
    r = workloads.employees(spark).select("edu", "income")
    for count_at in ("moderator", "last_worker"):
        led = discover.discover_union(r, "secure", count_at=count_at).ledger
        chain = sum(b for hop, _, _, _, b in led.rows if not hop.startswith(("sum", "inputs", "result")))
        assert led.measured_bytes == chain > 0


@pytest.mark.parametrize("boundary", ["shuffle", "table"])
def test_boundaries_and_party_grouping(spark, boundary):
    values = spark.createDataFrame([(i, 1, bytearray(v)) for i, v in ((0, b"a"), (0, b"b"), (1, b"a"))], "silo int, mask long, value binary")
    for group_by in ("party", "none"):
        chain = ValueChain(workers=2, group_by=group_by, boundary=boundary, partitions=3).start("r")
        tokens = chain.run_values(values, 3)
        assert sorted(r["k"] for r in tokens.groupBy("token").agg(F.count(F.lit(1)).alias("k")).collect()) == [1, 2]
        assert ("silo" in tokens.columns) == (group_by == "party")


def test_parallel_chains_in_discovery(spark):
    r = workloads.employees(spark).select("edu", "income")
    assert discover.discover_union(r, "secure", chains=(1, 2), partitions=2).fds == discover.discover_union(r).fds


def test_powers_and_large_group():
    g = Group.profile("modp3072")
    assert power(5, g.q - 2, g.p) == pow(5, g.q - 2, g.p) and power(7, 0, g.p) == 1
    assert g.encode_int(-3) * g.encode_int(3) % g.p == 1
    assert SumChain(g, 2, b"s").start("r").is_zero([4, -1, -3])


def test_keys_travel_first():
    assert ValueChain(workers=3).ring.elements_sent(4) == 3 * (4 + 3 - 1)


def test_measures(spark):
    mean, error, out = ledger.repeat(lambda: 7, 3)
    assert out == 7 and mean >= 0 and error >= 0
    a, b = ledger.Ledger("a", seconds=6.0), ledger.Ledger("b", seconds=2.0)
    a.sent_bytes("x", "p", "q", 50), b.sent_bytes("x", "p", "q", 10)
    assert ledger.overhead(a, b) == {"time": 3.0, "bytes": 5.0}
    points = spark.createDataFrame([(w, 3.0 * w + 1) for w in range(1, 6)], "w int, y double")
    line = ledger.trend(points, "w", "y").first()
    assert line["slope"] == pytest.approx(3) and line["r2"] == pytest.approx(1)
    r = workloads.employees(spark)
    s = baselines.soundness(baselines.intersected_local(r), expand(discover.discover_union(r).fds, 6))
    assert s["recall"] == 1.0 and s["precision"] < 1.0


def test_cost_trends(spark, sf):
    """Workers: elements and powers grow linearly. Parties: intersections grow beyond the chain from eight parties on."""
    swept = workloads.workers_sweep_supplier(spark, sf)
    for y in ("elements", "chain_elements_seen", "modexp"):
        assert ledger.trend(swept, "workers", y).first()["r2"] > 0.999
    rows = {r["m"]: r for r in workloads.parties_sweep_balance(spark, sf).collect()}
    assert [m for m, r in rows.items() if r["chain_cheaper"]] == [8, 10, 12]
    assert all(r["overlap_naive"] == r["overlap_linear"] for r in rows.values())


def test_sql_names(spark):
    register(spark)
    assert spark.sql("SELECT overlap_contribution(5) AS k, fd_specialises(3, 2, 1, 2) AS s").first() == (4, True)
    assert spark.sql("SELECT count(*) FROM lattice_edges(4, 2)").first()[0] == len(Lattice(4, 2).all_edges())


def test_stream_drops_old_versions_and_tells_status(spark, tmp_path):
    rows = [(1, 1, 0), (2, 1, 0), (1, 1, 1), (1, 2, 1), (3, 3, 0)]
    for i, row in enumerate(rows):
        spark.createDataFrame([row], "a int, b int, s int").coalesce(1).write.parquet(str(tmp_path / f"in/f{i}"))
    stream = spark.readStream.schema("a int, b int, s int").option("maxFilesPerTrigger", 1).option("recursiveFileLookup", True).parquet(str(tmp_path / "in"))
    op = FDStream(spark, ["a", "b"], [1, 2, 3], F.col("s"), str(tmp_path / "home"))
    last = op.run(stream)
    assert last == 4 and len(list((tmp_path / "home/state").iterdir())) == 2
    assert op.status(last, [FD(1, 1), FD(0, 2)]) == {FD(1, 1): False, FD(0, 2): False}
    assert {(r["mask"], r["present"]): r["n"] for r in op.counts(last).collect()}[(1, 3)] == 1


def test_late_rows_are_counted(spark, tmp_path):
    days = [("2024-01-01", 1), ("2024-01-09", 1), ("2024-01-02", 2), ("2024-01-09", 2)]
    for i, (d, v) in enumerate(days):
        spark.createDataFrame([(d, v)], "d string, v int").select(F.col("d").cast("timestamp").alias("ts"), "v").coalesce(1).write.parquet(str(tmp_path / f"in/f{i}"))
    stream = spark.readStream.schema("ts timestamp, v int").option("maxFilesPerTrigger", 1).option("recursiveFileLookup", True).parquet(str(tmp_path / "in"))
    silos = WindowSilos(spark, "ts", "day", late_days=3)
    silos.run(stream)
    assert tuple(silos.counts().first()) == (2, 3, 1)


def test_sessions(spark, tmp_path):
    rows = [(1, 0, "x"), (1, 30, "y"), (1, 500, "x"), (2, 0, "x"), (2, 30, "x")]
    df = spark.createDataFrame(rows, "u int, s int, v string").select("u", F.timestamp_seconds(F.col("s") + 1700000000).alias("ts"), "v")
    df.write.parquet(str(tmp_path / "in"))
    stream = spark.readStream.schema(df.schema).parquet(str(tmp_path / "in"))
    got = finished(session_violations(stream, "ts", "60 seconds", "u", "v"), "complete").collect()
    assert [(r["u"], r["n_values"]) for r in got] == [(1, 2)]


def test_hash_silos_keep_every_row(spark, sf):
    df = workloads.load(spark, sf, "orders")
    assert pt.rows_add_up(by_hash(df, 5, ["o_orderkey"]), df)
