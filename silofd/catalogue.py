"""Registered queries of the surrounding operators: joins, set operations, windows, strings, dates, maps, shapes."""

from __future__ import annotations

from pyspark.sql import DataFrame, SparkSession, Window
from pyspark.sql import functions as F

from silofd.functions.attrs import fd_frame, minimal_frame
from silofd.functions.sql import lhs_names, overlap_contribution, overlap_of, register, specialises
from silofd.operators import partitions as pt
from silofd.operators import relational as rel
from silofd.plans import discover
from silofd.plans.lattice import Lattice
from silofd.streaming.incremental import WindowSilos, finished, window_violations
from silofd.workloads import RELATIONS, _head, chunk_sql, chunked, counts_sql, load, query


@query("SELECT e.event_id, p.event_id AS before_id FROM (SELECT * FROM events WHERE event_type = 'purchase') AS e ASOF LEFT JOIN (SELECT user_id, ts, max(event_id) AS event_id FROM events WHERE event_type = 'click' GROUP BY 1, 2) AS p ON e.user_id = p.user_id AND e.ts >= p.ts")
def op_asof_join_events(spark: SparkSession, sf_dir: str) -> DataFrame:
    """Each purchase with the newest click of its user."""
    e = load(spark, sf_dir, "events").select("event_id", "user_id", "ts", "event_type")
    bought = e.where("event_type = 'purchase'").drop("event_type")
    clicks = e.where("event_type = 'click'").select("user_id", "ts", F.col("event_id").alias("before_id"))
    return rel.asof_join(bought, clicks, ["user_id"], "ts", "ts", ["before_id"]).select("event_id", "before_id")


@query("SELECT s_suppkey, p_partkey FROM supplier JOIN part ON p_retailprice >= s_acctbal AND p_retailprice < s_acctbal + 2.5")
def op_range_join_prices(spark: SparkSession, sf_dir: str) -> DataFrame:
    ranges = load(spark, sf_dir, "supplier").select("s_suppkey", F.col("s_acctbal").alias("low"), (F.col("s_acctbal") + 2.5).alias("high"))
    points = load(spark, sf_dir, "part").select("p_partkey", "p_retailprice")
    return rel.range_join(points, ranges, "p_retailprice", "low", "high", 10.0).select("s_suppkey", "p_partkey")


@query("SELECT o_custkey, o_orderkey FROM (SELECT *, row_number() OVER (PARTITION BY o_custkey ORDER BY o_totalprice DESC, o_orderkey) AS k FROM orders) AS t WHERE k <= 3")
def op_top_k_orders(spark: SparkSession, sf_dir: str) -> DataFrame:
    df = load(spark, sf_dir, "orders").select("o_custkey", "o_orderkey", "o_totalprice")
    return rel.top_k(df, ["o_custkey"], [F.desc("o_totalprice"), F.asc("o_orderkey")], 3).select("o_custkey", "o_orderkey")


@query("SELECT l_orderkey, l_linenumber, l_extendedprice FROM lineitem ORDER BY l_extendedprice DESC, l_orderkey, l_linenumber LIMIT 10")
def op_top_lines(spark: SparkSession, sf_dir: str) -> DataFrame:
    return load(spark, sf_dir, "lineitem").select("l_orderkey", "l_linenumber", "l_extendedprice").orderBy(F.desc("l_extendedprice"), "l_orderkey", "l_linenumber").limit(10)


@query("WITH c AS (SELECT c_nationkey AS k FROM customer), s AS (SELECT s_nationkey AS k FROM supplier) SELECT 'union' AS op, count(*) AS n FROM (SELECT k FROM c UNION SELECT k FROM s) UNION ALL SELECT 'union all', count(*) FROM (SELECT k FROM c UNION ALL SELECT k FROM s) UNION ALL SELECT 'intersect', count(*) FROM (SELECT k FROM c INTERSECT SELECT k FROM s) UNION ALL SELECT 'intersect all', count(*) FROM (SELECT k FROM c INTERSECT ALL SELECT k FROM s) UNION ALL SELECT 'except', count(*) FROM (SELECT k FROM c EXCEPT SELECT k FROM s) UNION ALL SELECT 'except all', count(*) FROM (SELECT k FROM c EXCEPT ALL SELECT k FROM s)")
def op_set_operations(spark: SparkSession, sf_dir: str) -> DataFrame:
    c, s = load(spark, sf_dir, "customer").select(F.col("c_nationkey").alias("k")), load(spark, sf_dir, "supplier").select(F.col("s_nationkey").alias("k"))
    found = {"union": c.union(s).distinct(), "union all": c.unionByName(s), "intersect": c.intersect(s), "intersect all": c.intersectAll(s), "except": c.subtract(s), "except all": c.exceptAll(s)}
    out = None
    for name, df in found.items():
        one = df.agg(F.lit(name).alias("op"), F.count(F.lit(1)).alias("n"))
        out = one if out is None else out.unionByName(one)
    return out


@query("SELECT d.doc_id, quality IS NULL AS unlabelled, quality IS NOT DISTINCT FROM toxic AS same FROM documents d LEFT JOIN labels l ON d.doc_id = l.doc_id")
def op_outer_and_null_safe(spark: SparkSession, sf_dir: str) -> DataFrame:
    both = load(spark, sf_dir, "documents").select("doc_id").join(load(spark, sf_dir, "labels"), "doc_id", "left")
    return both.select("doc_id", F.col("quality").isNull().alias("unlabelled"), F.equal_null("quality", "toxic").alias("same"))


@query("SELECT (SELECT count(*) FROM documents WHERE doc_id IN (SELECT doc_id FROM labels)) AS n_semi, (SELECT count(*) FROM documents WHERE doc_id NOT IN (SELECT doc_id FROM labels)) AS n_anti")
def op_semi_anti(spark: SparkSession, sf_dir: str) -> DataFrame:
    d, labels = load(spark, sf_dir, "documents").select("doc_id"), load(spark, sf_dir, "labels")
    count = lambda how, name: d.join(labels, "doc_id", how).agg(F.count(F.lit(1)).alias(name))
    return count("left_semi", "n_semi").join(count("left_anti", "n_anti"))


_V = f"{_head('SELECT * FROM supplier', RELATIONS['supplier'][1], False)}, valid AS (SELECT a, e.b FROM edges e JOIN counts x ON x.mask = a JOIN counts y ON y.mask = ab WHERE x.n = y.n)"


@query(f"{_V} SELECT lhs, rhs FROM valid v JOIN sets ON mask = a JOIN cols ON cols.b = v.b WHERE NOT EXISTS (SELECT 1 FROM valid g WHERE g.b = v.b AND g.a & v.a = g.a AND g.a <> v.a)")
def op_theta_minimal_fds(spark: SparkSession, sf_dir: str) -> DataFrame:
    """Minimality as a theta anti join on mask containment."""
    r = chunked(spark, sf_dir, "supplier")
    measures = discover.Measures(r)
    edges = Lattice(4).all_edges()
    measures.need(measures.of(edges))
    return minimal_frame(fd_frame(spark, [f for f in edges if measures.union_valid(f)], r.columns)).select("lhs", "rhs")


@query(f"{_V} SELECT CAST(f.a AS BIGINT) AS lhs_mask, f.b AS rhs, CAST(g.a AS BIGINT) AS of_mask FROM valid f JOIN valid g ON f.b = g.b AND g.a & f.a = g.a")
def op_specialisations(spark: SparkSession, sf_dir: str) -> DataFrame:
    """All pairs of a valid FD and one it specialises, by the SQL macro's column form."""
    r = chunked(spark, sf_dir, "supplier")
    measures = discover.Measures(r)
    edges = Lattice(4).all_edges()
    measures.need(measures.of(edges))
    held = spark.createDataFrame([(f.lhs, f.rhs) for f in edges if measures.union_valid(f)], "lhs_mask long, rhs int")
    g = held.select(F.col("lhs_mask").alias("of_mask"), F.col("rhs").alias("of_rhs"))
    return held.join(g, specialises(F.col("lhs_mask"), F.col("rhs"), F.col("of_mask"), F.col("of_rhs"))).select("lhs_mask", "rhs", "of_mask")


@query(f"SELECT attrs, CAST(n AS BIGINT) AS overlap, CAST(n AS BIGINT) AS by_contribution FROM (WITH base AS ({chunk_sql('supplier')}), l AS (SELECT mask, sum(c.n) AS n FROM ({counts_sql(RELATIONS['supplier'][1], True)}) AS c GROUP BY mask), g AS ({counts_sql(RELATIONS['supplier'][1])}), sets(mask, attrs) AS (VALUES (1, 's_suppkey'), (4, 's_nationkey'), (12, 's_nationkey,s_acctbal')) SELECT attrs, l.n - g.n AS n FROM l JOIN g USING (mask) JOIN sets USING (mask)) AS t")
def op_sql_functions(spark: SparkSession, sf_dir: str) -> DataFrame:
    """The registered SQL surface: set names, overlap aggregate, contribution macro."""
    register(spark)
    r = chunked(spark, sf_dir, "supplier")
    tokens = pt.values_of(r, [1, 4, 12])
    plain = tokens.groupBy("mask").agg(overlap_of(F.col("value")).alias("overlap"))
    tokens.groupBy("mask", "value").agg(F.count(F.lit(1)).alias("k")).createOrReplaceTempView("silofd_occurrences")
    macro = spark.sql("SELECT mask, sum(overlap_contribution(k)) AS by_contribution FROM silofd_occurrences GROUP BY mask")
    named = plain.join(macro, "mask").select(lhs_names(F.col("mask"), r.columns).alias("attrs"), "overlap", "by_contribution")
    return named.where(overlap_contribution(F.lit(0)) == 0)


@query("SELECT o_orderstatus, o_orderpriority, count(*) AS n, CAST(grouping(o_orderstatus, o_orderpriority) AS BIGINT) AS gid FROM orders GROUP BY CUBE (o_orderstatus, o_orderpriority)")
def op_cube_orders(spark: SparkSession, sf_dir: str) -> DataFrame:
    return load(spark, sf_dir, "orders").cube("o_orderstatus", "o_orderpriority").agg(F.count(F.lit(1)).alias("n"), F.grouping_id().alias("gid"))


@query("SELECT year(o_orderdate) AS y, month(o_orderdate) AS m, count(*) AS n FROM orders GROUP BY ROLLUP (1, 2)")
def op_rollup_dates(spark: SparkSession, sf_dir: str) -> DataFrame:
    dated = load(spark, sf_dir, "orders").select(F.year("o_orderdate").cast("long").alias("y"), F.month("o_orderdate").cast("long").alias("m"))
    return dated.rollup("y", "m").agg(F.count(F.lit(1)).alias("n"))


@query("SELECT o_orderkey, lag(o_orderkey) OVER w AS before_key, count(*) OVER (PARTITION BY o_custkey ORDER BY o_orderdate, o_orderkey ROWS BETWEEN 2 PRECEDING AND CURRENT ROW) AS n_recent, CAST(ntile(4) OVER w AS INT) AS quarter FROM orders WINDOW w AS (PARTITION BY o_custkey ORDER BY o_orderdate, o_orderkey)")
def op_windows_orders(spark: SparkSession, sf_dir: str) -> DataFrame:
    w = Window.partitionBy("o_custkey").orderBy("o_orderdate", "o_orderkey")
    return load(spark, sf_dir, "orders").select("o_orderkey", F.lag("o_orderkey").over(w).alias("before_key"), F.count(F.lit(1)).over(w.rowsBetween(-2, 0)).alias("n_recent"), F.ntile(4).over(w).alias("quarter"))


@query("SELECT page_id, lower(trim(regexp_extract(url, '^[a-z]+://([^/?#]+)', 1))) AS host, CAST(length(url) AS INT) AS n, CAST(levenshtein(substr(url, 1, 12), 'https://site') AS INT) AS apart FROM pages")
def op_strings_pages(spark: SparkSession, sf_dir: str) -> DataFrame:
    url = F.col("url")
    return load(spark, sf_dir, "pages").select("page_id", F.lower(F.trim(F.regexp_extract(url, "^[a-z]+://([^/?#]+)", 1))).alias("host"), F.length(url).alias("n"), F.levenshtein(F.substring(url, 1, 12), F.lit("https://site")).alias("apart"))


@query("SELECT c_custkey, CAST(floor(c_acctbal / 100) AS BIGINT) AS bucket, c_custkey % 7 AS residue, CAST(greatest(least(floor((c_acctbal + 1000) / 2200) + 1, 6), 0) AS BIGINT) AS wide FROM customer")
def op_math_customer(spark: SparkSession, sf_dir: str) -> DataFrame:
    """Coarser attributes: buckets make approximate dependencies exact ones."""
    return load(spark, sf_dir, "customer").select("c_custkey", F.floor(F.col("c_acctbal") / 100).alias("bucket"), F.pmod("c_custkey", F.lit(7)).alias("residue"), F.width_bucket(F.col("c_acctbal"), F.lit(-1000.0), F.lit(10000.0), F.lit(5)).alias("wide"))


@query("SELECT event_id, CAST(json_extract_string(props, '$.k') AS INT) AS k, CAST(json_extract_string(props, '$.k') AS INT) AS by_map, 1 AS n_entries FROM events")
def op_json_and_maps_events(spark: SparkSession, sf_dir: str) -> DataFrame:
    as_map = F.from_json("props", "map<string,int>")
    return load(spark, sf_dir, "events").select("event_id", F.get_json_object("props", "$.k").cast("int").alias("k"), F.element_at(as_map, "k").alias("by_map"), F.size(F.map_entries(as_map)).alias("n_entries"))


@query("SELECT o_orderpriority, count(*) FILTER (o_orderstatus = 'F') AS F, count(*) FILTER (o_orderstatus = 'O') AS O, count(*) FILTER (o_orderstatus = 'P') AS P FROM orders GROUP BY 1")
def op_pivot_orders(spark: SparkSession, sf_dir: str) -> DataFrame:
    wide = rel.pivoted(load(spark, sf_dir, "orders"), ["o_orderpriority"], "o_orderstatus", ["F", "O", "P"], F.count(F.lit(1)))
    return wide.na.fill(0)


@query(f"WITH base AS ({chunk_sql('supplier')}), counts AS ({counts_sql(RELATIONS['supplier'][1], True, masks=[4, 8])}), r AS (SELECT silo, count(*) AS n_rows FROM base GROUP BY 1) SELECT CAST(mask AS BIGINT) AS mask, 'silo' || silo AS name, n_rows - n AS value FROM counts JOIN r USING (silo)")
def op_reshape_errors(spark: SparkSession, sf_dir: str) -> DataFrame:
    """Errors of each silo side by side, and long again."""
    long = pt.local_errors(chunked(spark, sf_dir, "supplier"), [4, 8]).withColumn("silo", F.concat(F.lit("silo"), "silo"))
    names = ["silo0", "silo1", "silo2"]
    return rel.unpivoted(rel.pivoted(long, ["mask"], "silo", names, F.first("err")), ["mask"], names)


@query("SELECT n_nationkey, sha256(n_name) AS digest, CAST(strlen(n_name) AS INT) AS n_bytes FROM nation")
def op_hashes_nation(spark: SparkSession, sf_dir: str) -> DataFrame:
    return load(spark, sf_dir, "nation").select("n_nationkey", F.sha2(F.col("n_name"), 256).alias("digest"), F.octet_length("n_name").alias("n_bytes"))


@query("SELECT c_nationkey, CAST(bit_or(1 << m) AS BIGINT) AS segments, CAST(bit_count(bit_or(1 << m)) AS INT) AS n_segments FROM (SELECT c_nationkey, CAST(dense_rank() OVER (ORDER BY c_mktsegment) - 1 AS INT) AS m FROM customer) AS t GROUP BY 1")
def op_bitmaps_customer(spark: SparkSession, sf_dir: str) -> DataFrame:
    """Which market segments each nation has, as a bitmap."""
    df = load(spark, sf_dir, "customer").select("c_nationkey", "c_mktsegment")
    names = sorted(r[0] for r in df.select("c_mktsegment").distinct().collect())
    place = F.array_position(F.lit(names), F.col("c_mktsegment")) - 1
    held = df.groupBy("c_nationkey").agg(F.bit_or(F.call_function("shiftleft", F.lit(1).cast("long"), place.cast("int"))).alias("segments"))
    return held.withColumn("n_segments", F.bit_count("segments"))


_LINES = ["l_orderkey", "l_linenumber", "l_partkey", "l_suppkey", "l_quantity", "l_returnflag", "l_linestatus", "l_discount"]


def _line_sql() -> str:
    head = _head("SELECT * FROM lineitem", _LINES, False)
    valid = "SELECT a, e.b FROM edges e JOIN counts x ON x.mask = a JOIN counts y ON y.mask = ab WHERE x.n = y.n AND bit_count(a) <= 3"
    return f"{head}, valid AS ({valid}) SELECT lhs, rhs FROM valid v JOIN sets ON mask = a JOIN cols ON cols.b = v.b WHERE NOT EXISTS (SELECT 1 FROM valid g WHERE g.b = v.b AND g.a & v.a = g.a AND g.a <> v.a)"


@query(_line_sql())
def union_fds_lineitem_plain(spark: SparkSession, sf_dir: str) -> DataFrame:
    """The wide lattice, left sides of up to three of eight columns."""
    from silofd.sources.silos import by_hash

    r = by_hash(load(spark, sf_dir, "lineitem"), 3, ["l_orderkey", "l_linenumber"], _LINES)
    return discover.discover_union(r, lattice=Lattice(8, 3)).frame()


_EV = ["user_id", "event_type", "value"]


@query("WITH w AS (SELECT date_trunc('day', ts) AS day, event_type, user_id FROM events) SELECT day AS window_start, event_type, count(DISTINCT user_id) AS n_values FROM w GROUP BY 1, 2 HAVING count(DISTINCT user_id) > 1")
def stream_window_violations_events(spark: SparkSession, sf_dir: str) -> DataFrame:
    """Classes of event_type that break event_type -> user_id inside a day, from a stream with a watermark longer than its disorder."""
    stream = spark.readStream.schema(load(spark, sf_dir, "events").schema).parquet(f"{sf_dir}/events.parquet*")
    stream = stream.withColumn("ts", F.col("ts").cast("timestamp"))  # event time takes a time zone
    found = finished(window_violations(stream, "ts", "1 day", ["event_type"], "user_id", late="60 days"), "complete")
    return found.select(F.col("w.start").cast("timestamp_ntz").alias("window_start"), "event_type", "n_values")


@query("WITH base AS (SELECT *, date_trunc('day', ts) AS silo FROM events) SELECT count(DISTINCT silo) AS n_windows, count(*) AS n_rows, CAST(0 AS BIGINT) AS n_late FROM base")
def stream_windows_as_silos_events(spark: SparkSession, sf_dir: str) -> DataFrame:
    """Days as silos that grow from a stream: rows kept, rows that came too late."""
    days = WindowSilos(spark, "ts", "day", late_days=60)
    days.run(spark.readStream.schema(load(spark, sf_dir, "events").schema).parquet(f"{sf_dir}/events.parquet*"))
    return days.counts()


@query(f"{_head('''SELECT user_id, event_type, value, date_trunc('day', ts) AS silo FROM events''', _EV, True)}, valid AS (SELECT a, e.b FROM edges e JOIN counts x ON x.mask = a JOIN counts y ON y.mask = ab AND y.silo = x.silo GROUP BY a, e.b HAVING bool_and(x.n = y.n)) SELECT lhs, rhs FROM valid v JOIN sets ON mask = a JOIN cols ON cols.b = v.b WHERE NOT EXISTS (SELECT 1 FROM valid g WHERE g.b = v.b AND g.a & v.a = g.a AND g.a <> v.a)")
def stream_window_votes_events(spark: SparkSession, sf_dir: str) -> DataFrame:
    """FDs that hold in every day of the stream: each window votes, a sum chain of three workers counts."""
    days = WindowSilos(spark, "ts", "day", late_days=60)
    days.run(spark.readStream.schema(load(spark, sf_dir, "events").schema).parquet(f"{sf_dir}/events.parquet*"))
    return days.votes(_EV).frame()
