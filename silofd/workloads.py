"""Registered queries of the engine: workloads on the given tables and the SQL that recomputes their answers.

SQL takes another route: distinct counts of every attribute set, every edge, no pruning, minimality by mask containment."""

from __future__ import annotations

from collections.abc import Callable, Sequence
from itertools import combinations

from pyspark.sql import DataFrame, SparkSession
from pyspark.sql import functions as F

from silofd.functions.attrs import FD, expand, fd_frame, implies, mask_of, names_of
from silofd.functions.sql import LatticeEdges
from silofd.operators import elgamal
from silofd.operators import overlap as ov
from silofd.operators import partitions as pt
from silofd.operators.groups import Group
from silofd.operators.mixing import ParallelChains, SumChain, ValueChain, set_sizes, token_multiply
from silofd.plans import baselines, discover, ledger, screen, uses
from silofd.plans.lattice import Lattice, edge_frame
from silofd.sources.silos import SILO, SiloedRelation, align, by_time, by_value, chunk, full_copy
from silofd.streaming.incremental import FDStream, level_masks

Query = Callable[[SparkSession, str], DataFrame]
QUERIES: dict[str, Query] = {}
ORACLES: dict[str, str] = {}


def query(sql: str | None = None, name: str | None = None):
    def add(f: Query) -> Query:
        key = name or f.__name__
        QUERIES[key] = f
        if sql:
            ORACLES[key] = sql
        return f

    return add


def load(spark: SparkSession, sf_dir: str, name: str) -> DataFrame:
    return spark.read.parquet(f"{sf_dir}/{name}.parquet")


# -- relations ---------------------------------------------------------------------------------------------------------

# The two-silo employee table (silo, tid, six attributes).
EMPLOYEE_COLUMNS = ["edu", "edu_num", "marital", "occupation", "ethnicity", "income"]
EMPLOYEES = [
    (0, 1, "edu_p", 13, "Single", "occ_p", "eth_p", "hi"),
    (0, 2, "edu_p", 13, "Married", "occ_p", "eth_p", "hi"),
    (0, 3, "edu_q", 9, "Divorced", "occ_p", "eth_p", "hi"),
    (0, 4, "11th", 7, "Married", "Handlers", "African", "lo"),
    (0, 5, "edu_p", 13, "Married", "Sales", "African", "lo"),
    (1, 1, "edu_q", 9, "Divorced", "Sales", "eth_p", "lo"),
    (1, 2, "edu_q", 9, "Single", "Craft-repair", "eth_p", "lo"),
    (1, 3, "As-acdm", 12, "Single", "Server", "eth_p", "lo"),
    (1, 4, "edu_p", 13, "Divorced", "occ_p", "eth_p", "lo"),
    (1, 5, "11th", 7, "Married", "occ_p", "African", "hi"),
]


def employees(spark: SparkSession, sf_dir: str = "") -> SiloedRelation:
    rows = spark.createDataFrame(EMPLOYEES, "silo int, tid int, edu string, edu_num int, marital string, occupation string, ethnicity string, income string")
    return SiloedRelation(rows.select(SILO, *EMPLOYEE_COLUMNS), tuple(EMPLOYEE_COLUMNS), 2)


EMPLOYEE_SQL = "SELECT * FROM (VALUES " + ", ".join(str(r) for r in EMPLOYEES) + ") AS v(silo, tid, " + ", ".join(EMPLOYEE_COLUMNS) + ")"


# Two owners of accounts, each with its own table: customers (silo 0) and suppliers (silo 1).
ACCOUNT_COLUMNS = ["nation_key", "nation", "region", "acctbal", "band", "kind"]
_OWNERS = (("customer", "c"), ("supplier", "s"))


def accounts(spark: SparkSession, sf_dir: str) -> SiloedRelation:
    places = F.broadcast(frame(spark, sf_dir, "nation_region").select(F.col("n_nationkey").alias("nation_key"), F.col("n_name").alias("nation"), F.col("r_name").alias("region")))  # 25 rows
    parts = {}
    for i, (table, p) in enumerate(_OWNERS):
        rows = load(spark, sf_dir, table).select(F.col(f"{p}_nationkey").alias("nation_key"), F.col(f"{p}_acctbal").alias("acctbal"))
        rows = rows.withColumns({"band": F.floor(F.col("acctbal") / 1000).cast("int"), "kind": F.lit(table)})
        parts[i] = rows.join(places, "nation_key").select(*ACCOUNT_COLUMNS)
    return align(parts)


ACCOUNT_SQL = " UNION ALL ".join(f"SELECT {i} AS silo, n_nationkey AS nation_key, n_name AS nation, r_name AS region, {p}_acctbal AS acctbal, CAST(floor({p}_acctbal / 1000) AS INT) AS band, '{t}' AS kind FROM {t} JOIN nation ON {p}_nationkey = n_nationkey JOIN region ON n_regionkey = r_regionkey" for i, (t, p) in enumerate(_OWNERS))


def balance(spark: SparkSession) -> DataFrame:
    """The regenerable 625-row data set: class = sign(lw*ld - rw*rd)."""
    return digits(spark.range(625)).drop("id")


def digits(df: DataFrame) -> DataFrame:
    r = df.select("id", *[(F.floor(F.col("id") / 5**k) % 5 + 1).cast("int").alias(c) for c, k in (("lw", 3), ("ld", 2), ("rw", 1), ("rd", 0))])
    return r.withColumn("class", F.signum(F.col("lw") * F.col("ld") - F.col("rw") * F.col("rd")).cast("int"))


BALANCE_COLUMNS = ["lw", "ld", "rw", "rd", "class"]
GEO_SQL = "SELECT c_custkey, c_nationkey, c_mktsegment, n_name, n_regionkey, r_name FROM customer JOIN nation ON c_nationkey = n_nationkey JOIN region ON n_regionkey = r_regionkey"
# name -> (SQL of the relation, columns, key order)
RELATIONS: dict[str, tuple[str, list[str], list[str]]] = {
    "nation_region": ("SELECT n_nationkey, n_name, n_regionkey, r_name FROM nation JOIN region ON n_regionkey = r_regionkey", ["n_nationkey", "n_name", "n_regionkey", "r_name"], ["n_nationkey"]),
    "supplier": ("SELECT * FROM supplier", ["s_suppkey", "s_name", "s_nationkey", "s_acctbal"], ["s_suppkey"]),
    "customer": ("SELECT * FROM customer", ["c_custkey", "c_name", "c_nationkey", "c_acctbal", "c_mktsegment"], ["c_custkey"]),
    "geo": (GEO_SQL, ["c_custkey", "c_nationkey", "c_mktsegment", "n_name", "n_regionkey", "r_name"], ["c_custkey"]),
    "part": ("SELECT * FROM part", ["p_partkey", "p_name", "p_brand", "p_type", "p_size", "p_retailprice"], ["p_partkey"]),
    "orders": ("SELECT * FROM orders", ["o_orderkey", "o_custkey", "o_orderstatus", "o_totalprice", "o_orderdate", "o_orderpriority"], ["o_orderkey"]),
    "events": ("SELECT * FROM events", ["event_id", "ts", "user_id", "event_type", "value", "props"], ["event_id"]),
    "documents": ("SELECT * FROM documents", ["doc_id", "text", "lang", "source", "n_chars"], ["doc_id"]),
    "doc_labels": ("SELECT d.doc_id, lang, source, n_chars, quality, toxic FROM documents d JOIN labels l ON d.doc_id = l.doc_id", ["doc_id", "lang", "source", "n_chars", "quality", "toxic"], ["doc_id"]),
    "conversations": ("SELECT * FROM conversations", ["conv_id", "turn", "role", "text"], ["conv_id", "turn"]),
    "labels": ("SELECT * FROM labels", ["doc_id", "quality", "toxic"], ["doc_id"]),
    "pages": ("SELECT * FROM pages", ["page_id", "url", "html"], ["page_id"]),
    "nation": ("SELECT * FROM nation", ["n_nationkey", "n_name", "n_regionkey"], ["n_nationkey"]),
    "part5": ("SELECT * FROM part", ["p_name", "p_brand", "p_type", "p_size", "p_retailprice"], ["p_partkey"]),
}


def frame(spark: SparkSession, sf_dir: str, name: str) -> DataFrame:
    """The relation as a DataFrame with at least its columns and keys."""
    if name == "nation_region":
        return load(spark, sf_dir, "nation").join(F.broadcast(load(spark, sf_dir, "region")), F.col("n_regionkey") == F.col("r_regionkey"))  # both of fixed size
    if name == "geo":
        return load(spark, sf_dir, "customer").join(F.broadcast(frame(spark, sf_dir, "nation_region")), F.col("c_nationkey") == F.col("n_nationkey"))
    if name == "doc_labels":
        return load(spark, sf_dir, "documents").drop("text").join(load(spark, sf_dir, "labels"), "doc_id")
    return load(spark, sf_dir, "part" if name == "part5" else name)


def chunked(spark: SparkSession, sf_dir: str, name: str, m: int = 3, volume: int = 1) -> SiloedRelation:
    _, columns, keys = RELATIONS[name]
    return chunk(frame(spark, sf_dir, name), m, keys, volume, columns, compact=True)


# -- SQL builders ------------------------------------------------------------------------------------------------------


def chunk_sql(name: str, m: int = 3, volume: int = 1) -> str:
    sql, columns, keys = RELATIONS[name]
    cut = f"SELECT {', '.join(columns)}, CAST(ntile({m}) OVER (ORDER BY {', '.join(keys)}) - 1 AS INT) AS silo FROM ({sql}) AS b"
    if volume == 1:
        return cut
    copies = " UNION ALL ".join(f"SELECT {', '.join(columns)}, (silo - {k} + {m}) % {m} AS silo FROM cut" for k in range(volume))
    return f"WITH cut AS ({cut}) {copies}"


def _sets(n: int) -> list[int]:
    return list(range(1, 1 << n))


def counts_sql(columns: Sequence[str], per_silo: bool = False, source: str = "base", masks: Sequence[int] | None = None) -> str:
    silo = "silo, " if per_silo else ""
    group = " GROUP BY silo" if per_silo else ""
    return " UNION ALL ".join(f"SELECT {silo}{m} AS mask, count(*) AS n FROM (SELECT DISTINCT {silo}{', '.join(names_of(m, columns))} FROM {source}) AS s{m}{group}" for m in masks or _sets(len(columns)))


def _edges_values(n: int) -> str:
    return ", ".join(f"({a}, {b}, {a | 1 << b})" for a in _sets(n) for b in range(n) if not a >> b & 1)


def _names_values(columns: Sequence[str]) -> str:
    return ", ".join(f"({m}, '{','.join(names_of(m, columns))}')" for m in _sets(len(columns)))


_MINIMAL = "SELECT {extra}a, b FROM valid v WHERE NOT EXISTS (SELECT 1 FROM valid g WHERE {same}g.b = v.b AND g.a & v.a = g.a AND g.a <> v.a)"


def _head(base: str, columns: Sequence[str], per_silo: bool) -> str:
    return f"WITH base AS MATERIALIZED ({base}), counts AS MATERIALIZED ({counts_sql(columns, per_silo)}), edges(a, b, ab) AS (VALUES {_edges_values(len(columns))}), sets(mask, lhs) AS (VALUES {_names_values(columns)}), cols(b, rhs) AS (VALUES {', '.join(f'({i}, {c!r})' for i, c in enumerate(columns))})"


def union_fds_sql(base: str, columns: Sequence[str]) -> str:
    return f"{_head(base, columns, False)}, valid AS (SELECT a, e.b FROM edges e JOIN counts x ON x.mask = a JOIN counts y ON y.mask = ab WHERE x.n = y.n), best AS ({_MINIMAL.format(extra='', same='')}) SELECT lhs, rhs FROM best JOIN sets ON mask = a JOIN cols USING (b)"


def congenial_fds_sql(base: str, columns: Sequence[str]) -> str:
    valid = "SELECT a, e.b FROM edges e JOIN counts x ON x.mask = a JOIN counts y ON y.mask = ab AND y.silo = x.silo GROUP BY a, e.b HAVING bool_and(x.n = y.n)"
    return f"{_head(base, columns, True)}, valid AS ({valid}), best AS ({_MINIMAL.format(extra='', same='')}) SELECT lhs, rhs FROM best JOIN sets ON mask = a JOIN cols USING (b)"


def local_fds_sql(base: str, columns: Sequence[str]) -> str:
    valid = "SELECT x.silo, a, e.b FROM edges e JOIN counts x ON x.mask = a JOIN counts y ON y.mask = ab AND y.silo = x.silo WHERE x.n = y.n"
    return f"{_head(base, columns, True)}, valid AS ({valid}), best AS ({_MINIMAL.format(extra='silo, ', same='g.silo = v.silo AND ')}) SELECT silo, lhs, rhs FROM best JOIN sets ON mask = a JOIN cols USING (b)"


def false_positives_sql(base: str, columns: Sequence[str]) -> str:
    union = counts_sql(columns)
    return f"{_head(base, columns, True)}, whole AS MATERIALIZED ({union}), each AS (SELECT a, e.b, ab FROM edges e JOIN counts x ON x.mask = a JOIN counts y ON y.mask = ab AND y.silo = x.silo GROUP BY a, e.b, ab HAVING bool_and(x.n = y.n)) SELECT lhs, rhs FROM each JOIN whole x ON x.mask = a JOIN whole y ON y.mask = ab JOIN sets ON sets.mask = a JOIN cols USING (b) WHERE x.n <> y.n"


def _tested(base: str, columns: Sequence[str], guide: str | None = None, congenial: bool = False) -> str:
    """CTEs ``tested`` (edges a pruned search validates), ``visited`` (the sets they need) and ``best`` (what it finds); ``local`` has class counts per silo.
    ``guide`` subset or touch keeps the edges that a minimal congenial FD generalises or meets."""
    whole = counts_sql(columns)
    every = "SELECT a, e.b, ab FROM edges e JOIN local x ON x.mask = a JOIN local y ON y.mask = ab AND y.silo = x.silo GROUP BY a, e.b, ab HAVING bool_and(x.n = y.n)"
    union = "SELECT a, b, ab FROM edges JOIN whole x ON x.mask = a JOIN whole y ON y.mask = ab WHERE x.n = y.n"
    smaller = "SELECT 1 FROM {0} g WHERE g.b = e.b AND g.a & e.a = g.a AND g.a <> e.a"
    near = {None: "true", "subset": "EXISTS (SELECT 1 FROM guides g WHERE g.b = e.b AND g.a & e.a = g.a)", "touch": "EXISTS (SELECT 1 FROM guides g WHERE g.b = e.b AND g.a & e.a <> 0)"}[guide]
    return (
        f"WITH base AS MATERIALIZED ({base}), local AS MATERIALIZED ({counts_sql(columns, True)}), whole AS MATERIALIZED ({whole}), edges(a, b, ab) AS (VALUES {_edges_values(len(columns))}), "
        f"each AS MATERIALIZED ({every}), guides AS MATERIALIZED (SELECT a, b FROM each e WHERE NOT EXISTS ({smaller.format('each')})), "
        f"valid AS MATERIALIZED ({'SELECT a, b, ab FROM each' if congenial else union}), "
        f"tested AS MATERIALIZED (SELECT * FROM edges e WHERE {near} AND NOT EXISTS ({smaller.format('valid')})), "
        f"best AS (SELECT a, b FROM valid e WHERE NOT EXISTS ({smaller.format('valid')})), "
        "visited AS (SELECT a AS mask FROM tested UNION SELECT ab FROM tested), sent AS (SELECT coalesce(sum(n), 0) AS n FROM local JOIN visited USING (mask))"
    )


def errors_sql(base: str, columns: Sequence[str]) -> str:
    return f"WITH base AS ({base}), counts AS ({counts_sql(columns)}), sets(mask, lhs) AS (VALUES {_names_values(columns)}) SELECT lhs AS attrs, (SELECT count(*) FROM base) - n AS err FROM counts JOIN sets USING (mask)"


def overlap_sql(base: str, columns: Sequence[str]) -> str:
    parts = " UNION ALL ".join(f"SELECT '{','.join(names_of(m, columns))}' AS attrs, CAST(sum(k - 1) AS BIGINT) AS overlap FROM (SELECT count(DISTINCT silo) AS k FROM base GROUP BY {', '.join(names_of(m, columns))}) AS s{m}" for m in _sets(len(columns)))
    return f"WITH base AS ({base}) {parts}"


# -- worked examples ---------------------------------------------------------------------------------------------------


def named_sets(df: DataFrame, columns: Sequence[str]) -> DataFrame:
    names = F.create_map(*[x for m in _sets(len(columns)) for x in (F.lit(m).cast("long"), F.lit(",".join(names_of(m, columns))))])
    return df.select(F.element_at(names, F.col("mask")).alias("attrs"), *[c for c in df.columns if c != "mask"])


@query(f"WITH base AS ({ACCOUNT_SQL}), l AS (SELECT mask, CAST(sum(c.n) AS BIGINT) AS n FROM ({counts_sql(ACCOUNT_COLUMNS, True)}) c GROUP BY mask), g AS ({counts_sql(ACCOUNT_COLUMNS)}), sets(mask, attrs) AS (VALUES {_names_values(ACCOUNT_COLUMNS)}), r AS (SELECT count(*) AS k FROM base) SELECT attrs, k - l.n AS local_err, l.n - g.n AS overlap, k - g.n AS err FROM l JOIN g USING (mask) JOIN sets USING (mask), r")
def fig1_errors(spark: SparkSession, sf_dir: str) -> DataFrame:
    return named_sets(ov.global_error(accounts(spark, sf_dir), _sets(6)), ACCOUNT_COLUMNS)


@query(union_fds_sql(ACCOUNT_SQL, ACCOUNT_COLUMNS))
def fig1_union_fds(spark: SparkSession, sf_dir: str) -> DataFrame:
    return discover.discover_union(accounts(spark, sf_dir)).frame()


@query(congenial_fds_sql(ACCOUNT_SQL, ACCOUNT_COLUMNS))
def fig1_congenial_fds(spark: SparkSession, sf_dir: str) -> DataFrame:
    return discover.discover_congenial(accounts(spark, sf_dir)).frame()


@query(false_positives_sql(ACCOUNT_SQL, ACCOUNT_COLUMNS))
def fig1_false_positives(spark: SparkSession, sf_dir: str) -> DataFrame:
    r = accounts(spark, sf_dir)
    return fd_frame(spark, baselines.false_positives(r, discover.discover_union(r).fds), r.columns).select("lhs", "rhs")


@query("SELECT CAST(sum(k - 1) AS BIGINT) AS overlap FROM (SELECT count(DISTINCT o_orderstatus) AS k FROM orders GROUP BY o_custkey) AS t")
def fig4_overlap(spark: SparkSession, sf_dir: str) -> DataFrame:
    """Three sets: the customers with an order of each status."""
    sets = load(spark, sf_dir, "orders").select(F.col("o_orderstatus").alias("set_id"), F.col("o_custkey").alias("elem"))
    return ov.overlap_of_sets(sets, 3)


# -- partitions and errors ---------------------------------------------------------------------------------------------


@query("SELECT o_orderpriority, count(*) AS size FROM orders GROUP BY 1")
def class_sizes_orders_priority(spark: SparkSession, sf_dir: str) -> DataFrame:
    return pt.attribute_partition(load(spark, sf_dir, "orders"), ["o_orderpriority"])


@query("SELECT DISTINCT c_mktsegment, c_nationkey FROM customer")
def class_values_customer_segment_nation(spark: SparkSession, sf_dir: str) -> DataFrame:
    return pt.class_values(load(spark, sf_dir, "customer"), ["c_mktsegment", "c_nationkey"])


@query("SELECT count(*) AS n_rows, (SELECT count(*) FROM (SELECT DISTINCT o_custkey, o_orderstatus FROM orders)) AS n_classes, count(*) - (SELECT count(*) FROM (SELECT DISTINCT o_custkey, o_orderstatus FROM orders)) AS err FROM orders")
def partition_error_orders(spark: SparkSession, sf_dir: str) -> DataFrame:
    return pt.partition_error(load(spark, sf_dir, "orders"), ["o_custkey", "o_orderstatus"])


def _errors(name: str) -> Query:
    def run(spark: SparkSession, sf_dir: str) -> DataFrame:
        cols = RELATIONS[name][1]
        return named_sets(ov.global_error(chunked(spark, sf_dir, name), _sets(len(cols))).select("mask", "err"), cols)

    return run


for _n in ("customer", "part"):
    query(errors_sql(RELATIONS[_n][0], RELATIONS[_n][1]), f"errors_all_sets_{_n}")(_errors(_n))


def _keys(name: str) -> Query:
    def run(spark: SparkSession, sf_dir: str) -> DataFrame:
        cols = RELATIONS[name][1]
        return spark.createDataFrame([(",".join(names_of(m, cols)),) for m in pt.minimal_keys(frame(spark, sf_dir, name), cols)], "attrs string")

    return run


for _n in ("supplier", "part"):
    _s, _c, _ = RELATIONS[_n]
    query(f"WITH base AS ({_s}), counts AS ({counts_sql(_c)}), keys AS (SELECT mask FROM counts WHERE n = (SELECT count(*) FROM base)), sets(mask, attrs) AS (VALUES {_names_values(_c)}) SELECT attrs FROM keys k JOIN sets USING (mask) WHERE NOT EXISTS (SELECT 1 FROM keys g WHERE g.mask & k.mask = g.mask AND g.mask <> k.mask)", f"keys_{_n}")(_keys(_n))


@query("WITH base AS (SELECT * FROM supplier), counts AS (" + counts_sql(RELATIONS["supplier"][1]) + f"), edges(a, b, ab) AS (VALUES {_edges_values(4)}), sets(mask, lhs) AS (VALUES {_names_values(RELATIONS['supplier'][1])}), cols(b, rhs) AS (VALUES {', '.join(f'({i}, {c!r})' for i, c in enumerate(RELATIONS['supplier'][1]))}) SELECT lhs, rhs, x.n = y.n AS by_pairs, x.n = y.n AS by_error, x.n = y.n AS by_extremes FROM edges JOIN counts x ON x.mask = a JOIN counts y ON y.mask = ab JOIN sets ON sets.mask = a JOIN cols USING (b) WHERE bit_count(a) = 1")
def fd_pairs_vs_error_supplier(spark: SparkSession, sf_dir: str) -> DataFrame:
    df, cols, rows = load(spark, sf_dir, "supplier"), RELATIONS["supplier"][1], []
    for a in cols:
        rest = [c for c in cols if c != a]
        quick = pt.holds_by_extremes(df, [a], rest)
        rows += [(a, b, pt.holds_by_pairs(df, [a], b), pt.holds_by_error(df, [a], b), quick[b]) for b in rest]
    return spark.createDataFrame(rows, "lhs string, rhs string, by_pairs boolean, by_error boolean, by_extremes boolean")


@query("SELECT c_custkey, c_acctbal FROM customer WHERE c_acctbal IN (SELECT c_acctbal FROM customer GROUP BY 1 HAVING count(DISTINCT c_custkey) > 1)")
def violations_acctbal_custkey(spark: SparkSession, sf_dir: str) -> DataFrame:
    return pt.violations(load(spark, sf_dir, "customer"), ["c_acctbal"], "c_custkey").select("c_custkey", "c_acctbal")


@query("SELECT doc_id FROM documents WHERE text IN (SELECT text FROM documents GROUP BY 1 HAVING count(DISTINCT doc_id) > 1)")
def violations_text_docid(spark: SparkSession, sf_dir: str) -> DataFrame:
    return pt.violations(load(spark, sf_dir, "documents").select("doc_id", "text"), ["text"], "doc_id").select("doc_id")


@query(f"{_head(GEO_SQL, RELATIONS['geo'][1], False)} SELECT lhs, rhs FROM edges e JOIN counts x ON x.mask = a JOIN counts y ON y.mask = ab JOIN sets ON sets.mask = a JOIN cols USING (b) WHERE x.n = y.n")
def cover_implies_all_geo(spark: SparkSession, sf_dir: str) -> DataFrame:
    r = chunked(spark, sf_dir, "geo")
    return fd_frame(spark, expand(discover.discover_union(r).fds, 6), r.columns).select("lhs", "rhs")


@query(f"{_head(GEO_SQL, RELATIONS['geo'][1], False)} SELECT lhs, rhs, x.n = y.n AS implied FROM edges e JOIN counts x ON x.mask = a JOIN counts y ON y.mask = ab JOIN sets ON sets.mask = a JOIN cols USING (b) WHERE bit_count(a) <= 2")
def closure_geo(spark: SparkSession, sf_dir: str) -> DataFrame:
    r = chunked(spark, sf_dir, "geo")
    fds = discover.discover_union(r).fds
    rows = [(",".join(names_of(f.lhs, r.columns)), r.columns[f.rhs], implies(fds, f)) for f in Lattice(6, 2).all_edges()]
    return spark.createDataFrame(rows, "lhs string, rhs string, implied boolean")


# -- distributed validation ----------------------------------------------------------------------------------------------


@query(f"WITH base AS ({chunk_sql('orders')}), counts AS ({counts_sql(RELATIONS['orders'][1], True, masks=[2, 4, 6, 34])}), r AS (SELECT silo, count(*) AS n_rows FROM base GROUP BY 1) SELECT silo, mask, n_rows, n AS n_classes, n_rows - n AS err FROM counts JOIN r USING (silo)")
def local_errors_orders_m3(spark: SparkSession, sf_dir: str) -> DataFrame:
    return pt.local_errors(chunked(spark, sf_dir, "orders"), [2, 4, 6, 34])


def _tokens(relation: SiloedRelation, masks: Sequence[int]) -> DataFrame:
    return pt.values_of(relation, masks).withColumnRenamed("value", "token")


def _overlap(kind: str) -> Query:
    def run(spark: SparkSession, sf_dir: str) -> DataFrame:
        r, masks = chunked(spark, sf_dir, "part5", 4), _sets(5)
        if kind == "naive":
            found = ov.overlap_naive(r, masks)
        elif kind == "linear":
            found = ov.overlap_linear(_tokens(r, masks), 4)
        else:
            found = ov.overlap_closed(_tokens(r, masks))
        return named_sets(found.select("mask", F.col("overlap").cast("long").alias("overlap")), r.columns)

    return run


for _k in ("naive", "linear", "closed"):
    query(overlap_sql(chunk_sql("part5", 4), RELATIONS["part5"][1]), f"overlap_{_k}_part_m4")(_overlap(_k))


@query(f"WITH base AS ({chunk_sql('part5', 4)}), counts AS ({counts_sql(RELATIONS['part5'][1])}), sets(mask, attrs) AS (VALUES {_names_values(RELATIONS['part5'][1])}) SELECT attrs, n AS n_classes FROM counts JOIN sets USING (mask)")
def union_classes_incl_excl_part_m4(spark: SparkSession, sf_dir: str) -> DataFrame:
    r = chunked(spark, sf_dir, "part5", 4)
    return named_sets(ov.union_classes_incl_excl(r, _sets(5)).select("mask", F.col("n_classes").cast("long").alias("n_classes")), r.columns)


@query(errors_sql(chunk_sql("orders", 8, 3), RELATIONS["orders"][1]))
def global_error_orders_m8_sf3(spark: SparkSession, sf_dir: str) -> DataFrame:
    r = chunked(spark, sf_dir, "orders", 8, 3)
    return named_sets(ov.global_error(r, _sets(6)).select("mask", "err"), r.columns)


_C = RELATIONS["customer"][1]


@query(f"WITH base AS ({chunk_sql('customer')}), u AS ({counts_sql(_C)}), l AS (SELECT mask, CAST(sum(c.n) AS BIGINT) AS n FROM ({counts_sql(_C, True)}) c GROUP BY mask), edges(a, b, ab) AS (VALUES {_edges_values(5)}), sets(mask, lhs) AS (VALUES {_names_values(_C)}), cols(b, rhs) AS (VALUES {', '.join(f'({i}, {c!r})' for i, c in enumerate(_C))}) SELECT lhs, rhs, y.n - x.n AS local_drop, x.n - p.n AS overlap_lhs, y.n - q.n AS overlap_both, p.n = q.n AS valid FROM edges JOIN l x ON x.mask = a JOIN l y ON y.mask = ab JOIN u p ON p.mask = a JOIN u q ON q.mask = ab JOIN sets ON sets.mask = a JOIN cols USING (b)")
def validate_breakdown_customer(spark: SparkSession, sf_dir: str) -> DataFrame:
    r = chunked(spark, sf_dir, "customer")
    edges, measures = Lattice(5).all_edges(), discover.Measures(r)
    measures.need(measures.of(edges))
    rows = [(",".join(names_of(f.lhs, r.columns)), r.columns[f.rhs], *measures.breakdown(f).values()) for f in edges]
    return spark.createDataFrame(rows, "lhs string, rhs string, local_drop long, overlap_lhs long, overlap_both long, valid boolean")


# -- encryption and chains -------------------------------------------------------------------------------------------------


@query("SELECT count(n_name) AS n_restored, count(n_name) AS n_rerandomised, CAST(count(n_name) - count(DISTINCT n_name) AS INT) AS n_equal_ciphertexts FROM nation")
def elgamal_roundtrip(spark: SparkSession, sf_dir: str) -> DataFrame:
    g, seed = Group.profile("toy256"), b"fixed"
    keys = elgamal.keygen(g, seed, "w")
    restored = again = same = 0
    for r in load(spark, sf_dir, "nation").select("n_name").collect():
        v = g.hash_to_group(r[0].encode())
        c = elgamal.encrypt(g, v, keys.public, g.secret(seed, r[0]))
        d = elgamal.rerandomise(g, c, keys.public, g.secret(seed, r[0], 2))
        restored += elgamal.decrypt(g, c, keys.private) == v
        again += elgamal.decrypt(g, d, keys.private) == v
        same += c == d
    return spark.createDataFrame([(restored, again, same)], "n_restored long, n_rerandomised long, n_equal_ciphertexts int")


@query("SELECT a.n_nationkey AS a, b.n_nationkey AS b FROM nation a JOIN nation b ON a.n_regionkey = b.n_regionkey")
def value_chain_equality_nation(spark: SparkSession, sf_dir: str) -> DataFrame:
    nation = load(spark, sf_dir, "nation")
    values = nation.select(F.col("n_nationkey").alias("silo"), F.lit(1).cast("long").alias("mask"), F.encode(F.col("n_regionkey").cast("string"), "UTF-8").alias("value"))
    tokens = ValueChain(workers=3).start("equality").run_values(values)
    return tokens.select(F.col("silo").alias("a"), "token").join(tokens.select(F.col("silo").alias("b"), "token"), "token").select("a", "b")


@query("WITH c AS (SELECT DISTINCT c_nationkey AS k FROM customer), s AS (SELECT DISTINCT s_nationkey AS k FROM supplier) SELECT (SELECT count(*) FROM (SELECT k FROM c UNION SELECT k FROM s)) AS n_union, (SELECT count(*) FROM (SELECT k FROM c INTERSECT SELECT k FROM s)) AS n_all")
def secure_set_sizes_customer_supplier_nations(spark: SparkSession, sf_dir: str) -> DataFrame:
    return set_sizes(ValueChain(workers=3).start("sizes").run_values(_two_sets(spark, sf_dir))).select("n_union", "n_all")


def _two_sets(spark: SparkSession, sf_dir: str) -> DataFrame:
    a = load(spark, sf_dir, "customer").select(F.lit(0).alias("silo"), F.col("c_nationkey").alias("k"))
    b = load(spark, sf_dir, "supplier").select(F.lit(1).alias("silo"), F.col("s_nationkey").alias("k"))
    return a.union(b).distinct().select("silo", F.lit(1).cast("long").alias("mask"), F.encode(F.col("k").cast("string"), "UTF-8").alias("value"))


@query("SELECT n_nationkey AS k FROM nation WHERE n_nationkey IN (SELECT c_nationkey FROM customer) AND n_nationkey IN (SELECT s_nationkey FROM supplier)")
def revealed_common_nations(spark: SparkSession, sf_dir: str) -> DataFrame:
    """The workers' decryption-only round gives group elements back; an owner of the values matches them with its own hashes."""
    chain = ValueChain(workers=3).start("reveal")
    tokens = chain.run_values(_two_sets(spark, sf_dir))
    common = tokens.groupBy("token").agg(F.count_distinct("silo").alias("k")).where("k = 2").select("token")
    elements = chain.reveal(common)
    g, tag = chain.group, b"reveal|1"
    keys = [r[0] for r in load(spark, sf_dir, "nation").select("n_nationkey").collect()]
    own = spark.createDataFrame([(k, bytearray(g.to_bytes(g.hash_to_group(str(k).encode(), tag)))) for k in keys], "k int, element binary")
    return elements.join(F.broadcast(own), "element").select("k")


@query("SELECT a.n_nationkey AS a, b.n_nationkey AS b, a.n_regionkey = b.n_regionkey AND a.n_nationkey % 3 = b.n_nationkey % 3 AS same_product, true AS revealed FROM nation a JOIN nation b ON a.n_nationkey < b.n_nationkey")
def token_product_revealed(spark: SparkSession, sf_dir: str) -> DataFrame:
    """Products of the tokens of two values agree when both values do; the workers' roots give the product of the elements back."""
    chain, g, made = ValueChain(workers=2).start("product"), Group.profile("toy256"), []
    for r in load(spark, sf_dir, "nation").select("n_nationkey", "n_regionkey").collect():
        x, y = f"region {r[1]}".encode(), f"rest {r[0] % 3}".encode()
        product = back = token_multiply(g, chain.token(x), chain.token(y))
        for w in chain.workers:
            back = pow(back, pow(w.share, -1, g.q), g.p)
        made.append((r[0], product, back == g.hash_to_group(x) * g.hash_to_group(y) % g.p))
    rows = [(a, b, p == q, s and t) for a, p, s in made for b, q, t in made if a < b]
    return spark.createDataFrame(rows, "a int, b int, same_product boolean, revealed boolean")


@query("SELECT r_regionkey AS cand, count(n_nationkey) = 5 AS five_nations FROM region LEFT JOIN nation ON n_regionkey = r_regionkey GROUP BY 1")
def sum_chain_target(spark: SparkSession, sf_dir: str) -> DataFrame:
    """Does each region have five nations? Every nation is an input of 1, the target an input of -5."""
    ones = load(spark, sf_dir, "nation").select(F.col("n_regionkey").cast("long").alias("cand"), F.col("n_name").alias("source"), F.lit(1).cast("long").alias("value"))
    goal = load(spark, sf_dir, "region").select(F.col("r_regionkey").cast("long"), F.lit("target"), F.lit(-5).cast("long"))
    found = SumChain(workers=3).start("target").is_zero_many(ones.union(goal))
    return found.select(F.col("cand").cast("int").alias("cand"), F.col("zero").alias("five_nations"))


@query("SELECT a.n_nationkey AS a, b.n_nationkey AS b, a.n_regionkey = b.n_regionkey AS same FROM nation a JOIN nation b ON b.n_nationkey = a.n_nationkey + 1")
def sum_chain_int_equal(spark: SparkSession, sf_dir: str) -> DataFrame:
    chain = SumChain(workers=2).start("equal")
    keys = {r[0]: r[1] for r in load(spark, sf_dir, "nation").select("n_nationkey", "n_regionkey").collect()}
    return spark.createDataFrame([(k, k + 1, chain.equal(v, keys[k + 1])) for k, v in keys.items() if k + 1 in keys], "a int, b int, same boolean")


@query("SELECT (SELECT sum(r_regionkey) FROM region) = (SELECT sum(n_regionkey) FROM nation) AS equal_sums, true AS self_equal")
def sum_chain_sets_equal(spark: SparkSession, sf_dir: str) -> DataFrame:
    chain = SumChain(workers=3).start("sets")
    xs = [r[0] for r in load(spark, sf_dir, "region").select("r_regionkey").collect()]
    ys = [r[0] for r in load(spark, sf_dir, "nation").select("n_regionkey").collect()]
    return spark.createDataFrame([(chain.sums_equal(xs, ys), chain.sums_equal(ys, ys[::-1]))], "equal_sums boolean, self_equal boolean")


@query("SELECT o_orderpriority AS priority, count(DISTINCT o_orderstatus) = 3 AS unanimous FROM orders GROUP BY 1")
def sum_chain_votes(spark: SparkSession, sf_dir: str) -> DataFrame:
    """Three parties (order states) vote 1 if they hold an order of a priority; the chain tells whether all do."""
    seen = load(spark, sf_dir, "orders").select("o_orderpriority", "o_orderstatus").distinct()
    names = sorted(r[0] for r in seen.select("o_orderpriority").distinct().collect())
    held = {tuple(r) for r in seen.collect()}  # priorities x states
    chain = SumChain(workers=3).start("votes")
    return spark.createDataFrame([(p, chain.is_zero([*(int((p, s) in held) for s in "FOP"), -3])) for p in names], "priority string, unanimous boolean")


@query(overlap_sql(chunk_sql("nation_region"), RELATIONS["nation_region"][1]))
def parallel_chains_same_token(spark: SparkSession, sf_dir: str) -> DataFrame:
    """Overlaps counted on tokens that came through chains of two and three workers."""
    r = chunked(spark, sf_dir, "nation_region")
    chains = ParallelChains([2, 3], assign="by_party").start("parallel")
    tokens = chains.run_values(pt.values_of(r, _sets(4)))
    return named_sets(ov.overlap_linear(tokens, 3).select("mask", F.col("overlap").cast("long").alias("overlap")), r.columns)


@query(overlap_sql(chunk_sql("nation_region"), RELATIONS["nation_region"][1]))
def parallel_chains_by_hash(spark: SparkSession, sf_dir: str) -> DataFrame:
    """Values dealt to chains of one, two and four workers by hash, two tasks a hop."""
    r = chunked(spark, sf_dir, "nation_region")
    tokens = ParallelChains([1, 2, 4], assign="by_hash", partitions=2).start("dealt").run_values(pt.values_of(r, _sets(4)))
    return named_sets(ov.overlap_linear(tokens, 3).select("mask", F.col("overlap").cast("long").alias("overlap")), r.columns)


@query("SELECT r_regionkey AS cand, count(n_nationkey) = 5 AS five_nations FROM region LEFT JOIN nation ON n_regionkey = r_regionkey GROUP BY 1")
def parallel_sum_chains(spark: SparkSession, sf_dir: str) -> DataFrame:
    """The same sums on chains of two and three workers: a candidate's inputs go to one chain."""
    ones = load(spark, sf_dir, "nation").select(F.col("n_regionkey").cast("long").alias("cand"), F.col("n_name").alias("source"), F.lit(1).cast("long").alias("value"))
    goal = load(spark, sf_dir, "region").select(F.col("r_regionkey").cast("long"), F.lit("target"), F.lit(-5).cast("long"))
    found = ParallelChains([2, 3]).start("sums").is_zero_many(ones.union(goal))
    return found.select(F.col("cand").cast("int").alias("cand"), F.col("zero").alias("five_nations"))


# -- discovery ---------------------------------------------------------------------------------------------------------


@query(f"{_head('SELECT * FROM customer', _C, False)} SELECT lhs, rhs, x.n AS n_lhs, y.n AS n_both FROM edges e JOIN counts x ON x.mask = a JOIN counts y ON y.mask = ab JOIN sets ON sets.mask = a JOIN cols USING (b)")
def lattice_edges_5(spark: SparkSession, sf_dir: str) -> DataFrame:
    """Every candidate of the customer table with the classes of its left side and of both sides."""
    edges, measures = edge_frame(spark, Lattice(5), _C), discover.Measures(SiloedRelation(load(spark, sf_dir, "customer").select(*_C, F.lit(0).alias(SILO)), tuple(_C), 1))
    measures.need(_sets(5))
    classes = [(m, ",".join(names_of(m, _C)), measures.values(m)) for m in _sets(5)]
    both = [(",".join(names_of(f.lhs, _C)), _C[f.rhs], measures.values(f.lhs | 1 << f.rhs)) for f in Lattice(5).all_edges()]
    left = spark.createDataFrame([(lhs, n) for _, lhs, n in classes], "lhs string, n_lhs long")
    return edges.join(F.broadcast(left), "lhs").join(F.broadcast(spark.createDataFrame(both, "lhs string, rhs string, n_both long")), ["lhs", "rhs"]).select("lhs", "rhs", "n_lhs", "n_both")


@query("WITH e(a, b, ab) AS (VALUES " + _edges_values(4) + ") SELECT CAST(2 + c_custkey % 3 AS INT) AS n, a AS lhs_mask, b AS rhs, count(*) AS n_customers FROM customer JOIN e ON a < (1 << CAST(2 + c_custkey % 3 AS INT)) AND b < 2 + c_custkey % 3 WHERE bit_count(a) <= 2 GROUP BY 1, 2, 3")
def lattice_edges_udtf(spark: SparkSession, sf_dir: str) -> DataFrame:
    """The table function beside every customer, for a lattice of two to four columns by its key."""
    rows = load(spark, sf_dir, "customer").select((F.col("c_custkey") % 3 + 2).cast("int").alias("n"))
    return rows.lateralJoin(LatticeEdges(F.col("n").outer(), F.lit(2))).groupBy("n", "lhs_mask", "rhs").agg(F.count(F.lit(1)).alias("n_customers"))


@query(local_fds_sql(chunk_sql("customer"), _C))
def local_fds_customer_by_silo(spark: SparkSession, sf_dir: str) -> DataFrame:
    r = chunked(spark, sf_dir, "customer")
    rows = [(i, ",".join(names_of(f.lhs, r.columns)), r.columns[f.rhs]) for i, fds in discover.local_fds(r).items() for f in fds]
    return spark.createDataFrame(rows, "silo int, lhs string, rhs string")


WORKLOADS = ["nation_region", "supplier", "customer", "geo", "part", "orders", "events", "documents", "doc_labels", "conversations", "labels", "pages", "nation"]


def _union(name: str, mode: str = "plain", order: str = "level") -> Query:
    return lambda spark, sf_dir: discover.discover_union(chunked(spark, sf_dir, name), mode, order=order).frame()


def _congenial(name: str, mode: str = "plain", vote: str = "infer") -> Query:
    return lambda spark, sf_dir: discover.discover_congenial(chunked(spark, sf_dir, name), mode, vote).frame()


for _n in WORKLOADS:
    query(union_fds_sql(RELATIONS[_n][0], RELATIONS[_n][1]), f"union_fds_{_n}_plain")(_union(_n))
    query(congenial_fds_sql(chunk_sql(_n), RELATIONS[_n][1]), f"congenial_fds_{_n}")(_congenial(_n))
for _n in ("nation_region", "supplier"):
    query(union_fds_sql(RELATIONS[_n][0], RELATIONS[_n][1]), f"union_fds_{_n}_secure")(_union(_n, "secure"))
    query(congenial_fds_sql(chunk_sql(_n), RELATIONS[_n][1]), f"congenial_fds_{_n}_secure")(_congenial(_n, "secure"))
query(union_fds_sql(RELATIONS["customer"][0], _C), "union_fds_customer_depth_first")(_union("customer", order="depth"))
query(congenial_fds_sql(chunk_sql("customer"), _C), "congenial_fds_customer_direct_votes")(_congenial("customer", vote="direct"))
query(union_fds_sql(RELATIONS["customer"][0], _C), "centralised_fds_customer")(lambda spark, sf_dir: fd_frame(spark, discover.discover_local(load(spark, sf_dir, "customer"), _C), _C).select("lhs", "rhs"))


@query(congenial_fds_sql(chunk_sql("customer"), _C))
def congenial_closed_form_customer(spark: SparkSession, sf_dir: str) -> DataFrame:
    r = chunked(spark, sf_dir, "customer")
    return fd_frame(spark, discover.congenial_from_local(discover.local_fds(r), 5), r.columns).select("lhs", "rhs")


@query(union_fds_sql(RELATIONS["customer"][0], _C))
def guided_union_fds_customer(spark: SparkSession, sf_dir: str) -> DataFrame:
    return discover.discover_guided(chunked(spark, sf_dir, "customer"))[0].frame()


_P = RELATIONS["part"][1]


@query(" UNION ALL ".join(f"SELECT * FROM ({_tested(chunk_sql('part'), _P, g)} SELECT '{g or 'none'}' AS guide, (SELECT CAST(count(*) AS INT) FROM tested) AS tested, (SELECT CAST(count(*) AS INT) FROM best) AS n_fds) AS g{k}" for k, g in enumerate((None, "subset", "touch"))))
def guided_edges_saved_part(spark: SparkSession, sf_dir: str) -> DataFrame:
    """Edges validated without a guide, and with the subset and the touch rule."""
    r = chunked(spark, sf_dir, "part")
    full = discover.discover_union(r)
    rows = [("none", full.tested, len(full.fds))]
    for rule in ("subset", "touch"):
        u, _ = discover.discover_guided(r, rule=rule)
        rows.append((rule, u.tested, len(u.fds)))
    return spark.createDataFrame(rows, "guide string, tested int, n_fds int")


@query(f"{_head(chunk_sql('customer'), _C, True)}, whole AS ({counts_sql(_C)}), valid AS (SELECT x.silo, a, e.b, ab FROM edges e JOIN counts x ON x.mask = a JOIN counts y ON y.mask = ab AND y.silo = x.silo WHERE x.n = y.n), mine AS (SELECT a, b, ab FROM valid v WHERE silo = 0 AND NOT EXISTS (SELECT 1 FROM valid g WHERE g.silo = 0 AND g.b = v.b AND g.a & v.a = g.a AND g.a <> v.a)), each AS (SELECT a, b FROM valid GROUP BY 1, 2 HAVING count(*) = 3) SELECT lhs, rhs, CASE WHEN x.n = y.n THEN 'union' WHEN each.a IS NOT NULL THEN 'congenial only' ELSE 'fails elsewhere' END AS kind FROM mine m JOIN whole x ON x.mask = m.a JOIN whole y ON y.mask = m.ab LEFT JOIN each ON each.a = m.a AND each.b = m.b JOIN sets ON sets.mask = m.a JOIN cols ON cols.b = m.b")
def party_report_customer(spark: SparkSession, sf_dir: str) -> DataFrame:
    r = chunked(spark, sf_dir, "customer")
    u, c = discover.discover_guided(r)
    return discover.party_report(0, discover.local_fds(r)[0], u.fds, c.fds, r.columns, r)


# -- silo rules ----------------------------------------------------------------------------------------------------------

_GEO4 = ["c_custkey", "c_nationkey", "c_mktsegment", "n_name"]


@query(congenial_fds_sql(f"SELECT {', '.join(_GEO4)}, r_name AS silo FROM ({GEO_SQL}) AS g", _GEO4))
def geo_silos_fds(spark: SparkSession, sf_dir: str) -> DataFrame:
    return discover.discover_congenial(by_value(frame(spark, sf_dir, "geo"), F.col("r_name"), _GEO4)).frame()


@query(congenial_fds_sql("SELECT doc_id, source, n_chars, lang AS silo FROM documents", ["doc_id", "source", "n_chars"]))
def language_silos_fds(spark: SparkSession, sf_dir: str) -> DataFrame:
    return discover.discover_congenial(by_value(load(spark, sf_dir, "documents"), F.col("lang"), ["doc_id", "source", "n_chars"])).frame()


@query(congenial_fds_sql(f"SELECT {', '.join(RELATIONS['orders'][1])}, date_trunc('year', o_orderdate) AS silo FROM orders", RELATIONS["orders"][1]))
def year_silos_fds_orders(spark: SparkSession, sf_dir: str) -> DataFrame:
    return discover.discover_congenial(by_time(load(spark, sf_dir, "orders"), "o_orderdate", "year", RELATIONS["orders"][1])).frame()


# -- baselines and measures ------------------------------------------------------------------------------------------------


def _false(name: str) -> Query:
    def run(spark: SparkSession, sf_dir: str) -> DataFrame:
        r = chunked(spark, sf_dir, name)
        return fd_frame(spark, baselines.false_positives(r, discover.discover_union(r).fds), r.columns).select("lhs", "rhs")

    return run


for _n in ("customer", "part", "orders", "documents", "doc_labels"):
    query(false_positives_sql(chunk_sql(_n), RELATIONS[_n][1]), f"false_positives_local_intersection_{_n}")(_false(_n))


@query("SELECT CAST(m AS BIGINT) AS m, CAST(2 ** m - m - 1 AS BIGINT) AS n_intersections, CAST((2 ** m - m - 1) * (SELECT count(DISTINCT n_regionkey) FROM nation) AS BIGINT) AS intersected FROM (SELECT unnest([2, 3, 4, 6, 8]) AS m) AS t")
def intersection_count_by_parties(spark: SparkSession, sf_dir: str) -> DataFrame:
    """Intersections actually taken on one attribute that every party holds in full."""
    out, nation = None, load(spark, sf_dir, "nation")
    for m in (2, 3, 4, 6, 8):
        taken = ov.intersections(full_copy(nation, m, ["n_regionkey"]), [1]).where("size > 0")
        one = taken.agg(F.lit(m).cast("long").alias("m"), F.count(F.lit(1)).alias("n_intersections"), F.sum("size").alias("intersected"))
        out = one if out is None else out.unionByName(one)
    return out


@query(f"WITH base AS (SELECT * FROM part), counts AS ({counts_sql(RELATIONS['part5'][1])}), sets(mask, attrs) AS (VALUES {_names_values(RELATIONS['part5'][1])}) SELECT attrs, CAST(57 AS BIGINT) AS n_intersections, 57 * n AS intersected FROM counts JOIN sets USING (mask)")
def baseline_intersections_part_m6_fullcopy(spark: SparkSession, sf_dir: str) -> DataFrame:
    r = full_copy(load(spark, sf_dir, "part"), 6, RELATIONS["part5"][1])
    return named_sets(baselines.intersection_work(r, _sets(5)), r.columns)


query(union_fds_sql(RELATIONS["supplier"][0], RELATIONS["supplier"][1]), "baseline_two_counts_supplier")(lambda spark, sf_dir: baselines.by_sql_counts(chunked(spark, sf_dir, "supplier", 2)).frame())
query(union_fds_sql(RELATIONS["supplier"][0], RELATIONS["supplier"][1]), "baseline_two_counts_padded_supplier")(lambda spark, sf_dir: baselines.by_sql_counts(chunked(spark, sf_dir, "supplier", 2), pad=True).frame())
query(union_fds_sql(RELATIONS["nation_region"][0], RELATIONS["nation_region"][1]), "baseline_set_intersection_nation_region")(lambda spark, sf_dir: baselines.by_intersections(full_copy(frame(spark, sf_dir, "nation_region"), 3, RELATIONS["nation_region"][1])).frame())


def _modelled(spark: SparkSession, sf_dir: str, kind: str) -> DataFrame:
    """Ledger of one plaintext run, replayed for 1 to 10 workers at 3072 bits: messages depend on counts alone."""
    r = chunked(spark, sf_dir, "supplier")
    found = discover.discover_union(r) if kind == "union" else discover.discover_congenial(r)
    points = []
    for w in range(1, 11):
        led = ledger.Ledger(kind)
        if kind == "union":
            led.value_chain(found.ledger.n_values, w)
        led.sum_chain(found.ledger.n_edges, r.m + 1, w)
        points.append((w, led))
    return ledger.sweep(spark, "workers", points).select(F.col("value").cast("int").alias("workers"), "elements", "bytes", "modexp", "n_values", "n_edges")


_S = RELATIONS["supplier"][1]


def _ledger_sql(congenial: bool) -> str:
    n = "0" if congenial else "(SELECT n FROM sent)"
    return f"{_tested(chunk_sql('supplier'), _S, congenial=congenial)}, c AS (SELECT {n} AS n, (SELECT count(*) FROM tested) AS e), p AS (SELECT w, n, e, n * (2 * w + 1) + e * (2 * 4 + 2 * (w - 1) + 1) AS x FROM c, (SELECT unnest(range(1, 11)) AS w) AS t) SELECT CAST(w AS INT) AS workers, CAST(x AS BIGINT) AS elements, CAST(384 * x AS BIGINT) AS bytes, CAST(n * (5 * w - 1) + e * (12 + 5 * w - 3) AS BIGINT) AS modexp, CAST(n AS BIGINT) AS n_values, CAST(e AS BIGINT) AS n_edges FROM p"


@query(_ledger_sql(False))
def ledger_union_supplier_w1_10(spark: SparkSession, sf_dir: str) -> DataFrame:
    return _modelled(spark, sf_dir, "union")


@query(_ledger_sql(True))
def ledger_congenial_supplier_w1_10(spark: SparkSession, sf_dir: str) -> DataFrame:
    return _modelled(spark, sf_dir, "congenial")


# sets and edges of the first lattice level of four columns
_PAIR_MASKS = sorted({m for f in Lattice(4, 1).all_edges() for m in (f.lhs, f.lhs | 1 << f.rhs)})


@query(f"WITH base AS MATERIALIZED ({chunk_sql('supplier')}), n AS (SELECT CAST(sum(c.n) AS BIGINT) AS n FROM ({counts_sql(_S, True, masks=_PAIR_MASKS)}) AS c) SELECT CAST(w AS INT) AS workers, n AS n_values, n * (2 * w + 1) + 12 * (2 * 4 + 2 * (w - 1) + 1) AS elements, n * (2 * w + 1) AS chain_elements_seen, n * (5 * w - 1) + 12 * (12 + 5 * w - 3) AS modexp FROM n, (SELECT unnest([1, 2, 4, 7, 10]) AS w) AS t")
def workers_sweep_supplier(spark: SparkSession, sf_dir: str) -> DataFrame:
    """Real chains of 1 to 10 workers over the first lattice level; elements are those seen at the boundaries, and they and the powers grow linearly."""
    r, rows = chunked(spark, sf_dir, "supplier"), []
    for w in (1, 2, 4, 7, 10):
        led = discover.discover_union(r, "secure", lattice=Lattice(4, 1), workers=w).ledger
        rows.append((w, led.n_values, led.elements, led.measured_bytes // led.width, led.modexp))
    return spark.createDataFrame(rows, "workers int, n_values long, elements long, chain_elements_seen long, modexp long")


def _volumes(name: str) -> Query:
    def run(spark: SparkSession, sf_dir: str) -> DataFrame:
        """Data volume per party: union FDs stay, congenial ones meet them when every party holds all; values sent grow."""
        rows = []
        for volume in (1, 2, 3, 4, 6, 8):
            r = chunked(spark, sf_dir, name, 8, volume)
            u, c = discover.discover_guided(r)
            u.measures.need(_sets(len(r.columns)))
            rows.append((volume, len(u.fds), len(c.fds), sum(u.measures.values(m) for m in _sets(len(r.columns)))))
        return spark.createDataFrame(rows, "volume int, n_union int, n_congenial int, n_values long")

    return run


def _volumes_sql(name: str) -> str:
    sql, columns, _ = RELATIONS[name]
    return " UNION ALL ".join(
        f"SELECT {v} AS volume, (SELECT CAST(count(*) AS INT) FROM ({union_fds_sql(sql, columns)}) AS u) AS n_union, (SELECT CAST(count(*) AS INT) FROM ({congenial_fds_sql(chunk_sql(name, 8, v), columns)}) AS c) AS n_congenial, "
        f"(WITH base AS ({chunk_sql(name, 8, v)}) SELECT CAST(sum(x.n) AS BIGINT) FROM ({counts_sql(columns, True)}) AS x) AS n_values"
        for v in (1, 2, 3, 4, 6, 8)
    )


for _n, _k in (("part5", "part"), ("supplier", "supplier")):
    query(_volumes_sql(_n), f"volume_sweep_{_k}_m8")(_volumes(_n))

BALANCE_SQL = "SELECT lw, ld, rw, rd, CAST(sign(lw * ld - rw * rd) AS INT) AS class FROM (SELECT CAST(i // 125 % 5 + 1 AS INT) AS lw, CAST(i // 25 % 5 + 1 AS INT) AS ld, CAST(i // 5 % 5 + 1 AS INT) AS rw, CAST(i % 5 + 1 AS INT) AS rd FROM (SELECT unnest(range(625)) AS i) AS t) AS s"
_BALANCE_CHUNKS = f"SELECT *, CAST(ntile(3) OVER (ORDER BY lw, ld, rw, rd) - 1 AS INT) AS silo FROM ({BALANCE_SQL}) AS b"


_BALANCE_ORDERS = f"SELECT {', '.join(BALANCE_COLUMNS[:4])}, CAST(sign(lw * ld - rw * rd) AS INT) AS class, CAST(ntile(3) OVER (ORDER BY i) - 1 AS INT) AS silo FROM (SELECT o_orderkey AS i, {', '.join(f'CAST(o_orderkey // {5**k} % 5 + 1 AS INT) AS {c}' for c, k in zip(BALANCE_COLUMNS[:4], (3, 2, 1, 0)))} FROM orders) AS s"


@query(f"{_tested(_BALANCE_ORDERS, BALANCE_COLUMNS)}, c AS (SELECT count(*) AS k FROM guides) SELECT (SELECT CAST(count(*) AS INT) FROM tested) AS tested, (SELECT CAST(count(*) AS INT) FROM best) AS n_union, CAST(k AS INT) AS n_congenial, CAST(n AS INT) AS n_values FROM c, sent")
def balance_m3_counts(spark: SparkSession, sf_dir: str) -> DataFrame:
    """The scale of the 625-row set on every order: weights and distances are digits of its key in base five; three chunks by key."""
    r = chunk(digits(load(spark, sf_dir, "orders").withColumnRenamed("o_orderkey", "id")), 3, ["id"], columns=BALANCE_COLUMNS)
    u, c = discover.discover_union(r), discover.discover_congenial(r)
    return spark.createDataFrame([(u.tested, len(u.fds), len(c.fds), u.ledger.n_values)], "tested int, n_union int, n_congenial int, n_values int")


def balance_relation(spark: SparkSession, m: int = 3) -> SiloedRelation:
    return chunk(balance(spark), m, BALANCE_COLUMNS[:4], columns=BALANCE_COLUMNS)


_FIRST = sorted({m for f in Lattice(5, 1).all_edges() for m in (f.lhs, f.lhs | 1 << f.rhs)})
_PARTIES = (2, 3, 4, 6, 7, 8, 10, 12)


@query(f"WITH base AS MATERIALIZED ({BALANCE_SQL}), n AS (SELECT CAST(sum(c.n) AS BIGINT) AS n FROM ({counts_sql(BALANCE_COLUMNS, masks=_FIRST)}) AS c), p AS (SELECT unnest({list(_PARTIES)}) AS m) SELECT CAST(m AS INT) AS m, CAST({len(_FIRST)} * (2 ** m - m - 1) AS BIGINT) AS n_intersections, CAST(n * (2 ** m - m - 1) AS BIGINT) AS intersected, n * m AS chain_values, CAST(n * m * (2 ** (m - 1) - 1) * 32 AS BIGINT) AS baseline_bytes, n * m * 7 * 384 AS chain_bytes, m >= 8 AS chain_cheaper, n * (m - 1) AS overlap_naive, n * (m - 1) AS overlap_linear FROM n, p")
def parties_sweep_balance(spark: SparkSession, sf_dir: str) -> DataFrame:
    """Growing number of parties that hold all rows, first lattice level: every intersection is taken on token sets (2^m of them), the
    chain's values grow in proportion to m. A k-way intersection moves the sets of its k members."""
    out = None
    for m in _PARTIES:
        r = full_copy(balance(spark), m, BALANCE_COLUMNS)
        taken = ov.intersections(r, _FIRST)
        sign = F.when(F.bit_count("parties") % 2 == 0, 1).otherwise(-1)
        tokens = ov.silo_tokens(r, _FIRST)
        sizes = tokens.groupBy("silo").agg(F.count(F.lit(1)).alias("n"))
        member = taken.select("parties").distinct().join(sizes, F.getbit("parties", F.col("silo")) == 1)
        bytes_of = member.agg((F.sum("n") * baselines.SYMMETRIC_BYTES).alias("baseline_bytes"))
        naive = taken.agg(F.lit(m).alias("m"), F.count(F.lit(1)).alias("n_intersections"), F.sum("size").alias("intersected"), F.sum(sign * F.col("size")).alias("overlap_naive"))
        chain = tokens.agg(F.count(F.lit(1)).alias("chain_values")).withColumn("chain_bytes", F.col("chain_values") * 7 * 384)
        linear = ov.overlap_linear(tokens, m).agg(F.sum("overlap").alias("overlap_linear"))
        row = [x for frame in (naive, chain, linear, bytes_of) for x in frame.first().asDict().items()]
        out = [*(out or []), dict(row)]
    rows = [(d["m"], d["n_intersections"], d["intersected"], d["chain_values"], d["baseline_bytes"], d["chain_bytes"], d["chain_bytes"] < d["baseline_bytes"], d["overlap_naive"], d["overlap_linear"]) for d in out]
    return spark.createDataFrame(rows, "m int, n_intersections long, intersected long, chain_values long, baseline_bytes long, chain_bytes long, chain_cheaper boolean, overlap_naive long, overlap_linear long")


query(congenial_fds_sql(chunk_sql("customer"), _C), "baseline_vote_intersection_customer")(lambda spark, sf_dir: baselines.congenial_by_intersections(chunked(spark, sf_dir, "customer")).frame())


@query(f"{_tested(_BALANCE_CHUNKS.replace('ntile(3)', 'ntile(2)'), BALANCE_COLUMNS)}, c AS (SELECT (SELECT count(*) FROM tested) AS e, (SELECT n FROM sent) AS n, (SELECT sum(bit_count(a) + 1) FROM tested) AS k) SELECT 'chains' AS method, CAST(e AS INT) AS tested, CAST((SELECT count(*) FROM best) AS INT) AS n_fds, CAST(384 * (n * 5 + e * (2 * 3 + 2 + 1)) AS BIGINT) AS bytes FROM c UNION ALL SELECT 'secure sql', CAST(e AS INT), CAST((SELECT count(*) FROM best) AS INT), CAST(8 * k * 1250 AS BIGINT) FROM c")
def secure_sql_comparison_balance(spark: SparkSession, sf_dir: str) -> DataFrame:
    """Two databases, the 625-row set: the chains of two workers (elements at 3072 bits) against two padded counts an edge. The SQL side
    counts its inputs alone, not the circuits that a generic engine would evaluate over them."""
    r = balance_relation(spark, 2)
    mine, theirs = discover.discover_union(r, "secure", workers=2), baselines.by_sql_counts(r, pad=True)
    rows = [("chains", mine.tested, len(mine.fds), mine.ledger.elements * 384), ("secure sql", theirs.tested, len(theirs.fds), theirs.ledger.bytes)]
    return spark.createDataFrame(rows, "method string, tested int, n_fds int, bytes long")


def _disclosure_sql() -> str:
    union, votes = _tested(chunk_sql("supplier"), _S, "subset"), _tested(chunk_sql("supplier"), _S, congenial=True)
    first = "SELECT 'union' AS mode, * FROM (VALUES ('party', 'verdict per candidate', e), ('moderator', 'tokens, their number per party and how many parties share one', n), ('moderator', 'overlap of each attribute set, sum-chain results', e), ('worker before the last', 'permuted ciphertexts', n), ('last worker', 'tokens', n)) AS v(role, sees, n)"
    second = "SELECT 'congenial' AS mode, * FROM (VALUES ('party', 'verdict per candidate', e), ('moderator', 'sum-chain results', e), ('worker 1', 'encrypted votes', e * 4), ('later workers', 'one ciphertext per candidate', e), ('last worker', 'sum-chain results', e)) AS v(role, sees, n)"
    counted = "c AS (SELECT (SELECT n FROM sent) AS n, (SELECT count(*) FROM tested) AS e)"
    return " UNION ALL ".join(f"SELECT mode, role, sees, CAST(n AS BIGINT) AS n, 3 AS workers FROM ({head}, {counted} SELECT x.* FROM c, LATERAL ({body}) AS x) AS d{k}" for k, (head, body) in enumerate(((union, first), (votes, second))))


@query(_disclosure_sql())
def disclosure_supplier(spark: SparkSession, sf_dir: str) -> DataFrame:
    r = chunked(spark, sf_dir, "supplier")
    u, c = discover.discover_guided(r)
    return ledger.disclosure(spark, "union", u.ledger, 3, 3).union(ledger.disclosure(spark, "congenial", c.ledger, 3, 3))


@query()
def measured_overhead_nation_region(spark: SparkSession, sf_dir: str) -> DataFrame:
    """Seconds (mean and standard error of three runs) and bytes of the secure modes against the plain ones, and their ratios."""
    r, rows = chunked(spark, sf_dir, "nation_region"), []
    for kind, run in (("union", discover.discover_union), ("congenial", discover.discover_congenial)):
        plain_s, plain_se, plain = ledger.repeat(lambda run=run: run(r))
        secure_s, secure_se, secure = ledger.repeat(lambda run=run: run(r, "secure", group=Group.profile("modp2048")))
        ratio = ledger.overhead(secure.ledger, plain.ledger)
        rows.append((kind, plain_s, plain_se, secure_s, secure_se, secure_s / plain_s, plain.ledger.bytes, secure.ledger.bytes, ratio["bytes"], len(secure.fds)))
    return spark.createDataFrame(rows, "kind string, plain_s double, plain_se double, secure_s double, secure_se double, time_ratio double, plain_bytes long, secure_bytes long, byte_ratio double, n_fds int")


@query()
def measured_threads_and_chains_nation_region(spark: SparkSession, sf_dir: str) -> DataFrame:
    """One thread and one chain, more threads a hop, several chains: seconds of the secure union search, and its FDs, which stay the same."""
    r, rows = chunked(spark, sf_dir, "nation_region"), []
    for partitions, chains in ((1, None), (2, None), (4, None), (1, (3, 3)), (1, (2, 3, 3, 4))):
        mean, error, found = ledger.repeat(lambda p=partitions, c=chains: discover.discover_union(r, "secure", chains=c, partitions=p, group=Group.profile("modp2048"), lattice=Lattice(4, 1)), 2)
        rows.append((partitions, len(chains) if chains else 1, mean, error, len(found.fds)))
    return spark.createDataFrame(rows, "threads int, chains int, seconds double, error double, n_fds int")


# -- screens, streams, uses ------------------------------------------------------------------------------------------------

_EV = ["user_id", "event_type", "value", "props"]


@query(union_fds_sql("SELECT * FROM events", _EV))
def sample_screen_events(spark: SparkSession, sf_dir: str) -> DataFrame:
    r = chunk(load(spark, sf_dir, "events"), 3, ["event_id"], columns=_EV)
    fds, _, _ = screen.screened_union(r, _EV, one_in=4)
    return fd_frame(spark, fds, r.columns).select("lhs", "rhs")


@query(f"WITH base AS (SELECT * FROM events), counts AS ({counts_sql(_EV)}), sets(mask, attrs) AS (VALUES {_names_values(_EV)}) SELECT attrs, n AS exact, true AS close FROM counts JOIN sets USING (mask)")
def sketch_screen_events(spark: SparkSession, sf_dir: str) -> DataFrame:
    """Approximate class counts of every set in one pass, beside the exact ones: within five deviations, and within three when counts are few."""
    df = load(spark, sf_dir, "events")
    exact = pt.level_presence(SiloedRelation(df.select(*_EV, F.lit(0).alias(SILO)), tuple(_EV), 1), _sets(4)).groupBy("mask").agg(F.sum("n").alias("exact"))
    both = screen.sketched_classes(df, _EV, _sets(4)).join(exact, "mask")
    return named_sets(both.select("mask", "exact", (F.abs(F.col("estimate") - F.col("exact")) <= 5 * 0.02 * F.col("exact") + 3).alias("close")), _EV)


_EV_EDGES_MASKS = level_masks(4, 2)


@query(f"WITH base AS (SELECT * FROM events), counts AS ({counts_sql(_EV)}), sets(mask, attrs) AS (VALUES {_names_values(_EV)}) SELECT attrs, n AS n_classes FROM counts JOIN sets USING (mask) WHERE bit_count(mask) <= 3")
def stream_fd_state_events(spark: SparkSession, sf_dir: str) -> DataFrame:
    stream = spark.readStream.schema(load(spark, sf_dir, "events").schema).parquet(f"{sf_dir}/events.parquet*")
    op = FDStream(spark, _EV, _EV_EDGES_MASKS)
    last = op.run(stream)
    return named_sets(op.counts(last).groupBy("mask").agg(F.sum("n").alias("n_classes")), _EV)


@query(GEO_SQL)
def bcnf_geo_split(spark: SparkSession, sf_dir: str) -> DataFrame:
    """Split by the discovered FDs and joined again: the relation comes back."""
    r = chunked(spark, sf_dir, "geo")
    fds = discover.discover_union(r).fds
    whole = frame(spark, sf_dir, "geo").select(*r.columns)
    return uses.rejoin(uses.fragments(whole, uses.decompose(fds, 6), r.columns), r.columns)


@query("WITH c AS (SELECT c_nationkey, c_mktsegment, count(*) AS n FROM customer GROUP BY 1, 2), r AS (SELECT *, row_number() OVER (PARTITION BY c_nationkey ORDER BY n DESC, c_mktsegment) AS k, CAST(sum(n) OVER (PARTITION BY c_nationkey) AS BIGINT) AS t, count(*) OVER (PARTITION BY c_nationkey) AS d FROM c) SELECT c_nationkey, c_mktsegment AS majority, t AS n_rows, n AS n_agree FROM r WHERE k = 1 AND d > 1")
def repair_segment_by_nation(spark: SparkSession, sf_dir: str) -> DataFrame:
    return pt.suggest_repairs(load(spark, sf_dir, "customer"), ["c_nationkey"], "c_mktsegment")


@query(f"SELECT n_name, n_regionkey, r_name, c_mktsegment, count(*) AS n FROM ({GEO_SQL}) AS g GROUP BY 1, 2, 3, 4")
def reduced_grouping_geo(spark: SparkSession, sf_dir: str) -> DataFrame:
    r = chunked(spark, sf_dir, "geo")
    return uses.grouped(frame(spark, sf_dir, "geo"), r.columns, ["n_name", "n_regionkey", "r_name", "c_mktsegment"], discover.discover_union(r).fds, F.count(F.lit(1)).alias("n"))


@query(" UNION ALL ".join(f"SELECT '{c}' AS column, count(*) AS n_rows, count_if({c} IS NULL) AS n_null, count(DISTINCT {c}) AS n_distinct, count(DISTINCT {c}) = count(*) AS is_key FROM part" for c in RELATIONS["part"][1]))
def profile_part(spark: SparkSession, sf_dir: str) -> DataFrame:
    return uses.profile(load(spark, sf_dir, "part"))


_NL = ["doc_id", "lang", "source", "n_chars", "quality", "toxic"]


@query(union_fds_sql("SELECT d.doc_id, lang, source, n_chars, quality, toxic FROM documents d LEFT JOIN labels l ON d.doc_id = l.doc_id", _NL))
def union_fds_null_equals_null(spark: SparkSession, sf_dir: str) -> DataFrame:
    return discover.discover_union(_unlabelled(spark, sf_dir)).frame()


def _unlabelled(spark: SparkSession, sf_dir: str) -> SiloedRelation:
    df = load(spark, sf_dir, "documents").drop("text").join(load(spark, sf_dir, "labels"), "doc_id", "left")
    return chunk(df, 3, ["doc_id"], columns=_NL)


@query(union_fds_sql("SELECT d.doc_id, lang, source, n_chars, coalesce(CAST(quality AS VARCHAR), 'null ' || d.doc_id) AS quality, coalesce(CAST(toxic AS VARCHAR), 'null ' || d.doc_id) AS toxic FROM documents d LEFT JOIN labels l ON d.doc_id = l.doc_id", _NL))
def union_fds_nulls_apart(spark: SparkSession, sf_dir: str) -> DataFrame:
    return discover.discover_union(_unlabelled(spark, sf_dir).nulls_apart()).frame()


def flagship(spark: SparkSession, sf_dir: str) -> DataFrame:
    return QUERIES["union_fds_customer_plain"](spark, sf_dir)


def mask_for(name: str, attrs: Sequence[str]) -> int:
    return mask_of(attrs, RELATIONS[name][1])


__all__ = ["FD", "ORACLES", "QUERIES", "flagship"]
