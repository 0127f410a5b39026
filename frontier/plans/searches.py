"""Queries for every search method, baseline, measure and experiment, with SQL."""

from __future__ import annotations

import math
import time
from collections.abc import Callable

from pyspark.sql import DataFrame, SparkSession
from pyspark.sql import functions as F

from frontier.operators import derived, methods
from frontier.operators.search import Options, placed, search, size_of
from frontier.plans import measures, oracle
from frontier.plans.session import ensure_checkpoints
from frontier.plans.validate import validate_tree
from frontier.sources import generators as g
from frontier.sources.tables import GRAPHS, line_rmat, line_rmat_sql, line_uniform, line_uniform_sql, load

QUERIES: dict[str, Callable[[SparkSession, str], DataFrame]] = {}
SQL: dict[str, str] = {}

SIZE = "(SELECT max(greatest(src, dst)) + 1 FROM e)"
PARTS = "(SELECT count(*) FROM part)"
OWNERS = (1, 2, 4, 8)


def add(name: str, run: Callable[[SparkSession, str], DataFrame], sql: str | None = None) -> None:
    QUERIES[name] = run
    if sql:
        SQL[name] = sql


def _n(spark: SparkSession, d: str) -> int:
    return load(spark, d, "part").count()


def _scale(n: int) -> int:
    return max(1, (n - 1).bit_length())


SCALE = "(SELECT greatest(1, ceil(log2(count(*))))::BIGINT FROM part)"
SIDE = "(SELECT floor(sqrt(count(*)))::BIGINT FROM part)"
CLIQUES = "(SELECT greatest(1, count(*) // 160) FROM part)"


def _m(scale: str, per_vertex: int = 8) -> str:
    return f"({per_vertex} * (1 << {scale}))"


def _rmat(s: SparkSession, d: str, less: int = 0, **options) -> DataFrame:
    """2**scale vertices, fewer by ``less`` powers of two, at the same number of edges."""
    scale = _scale(_n(s, d))
    return g.rmat(s, max(1, scale - less), 8 << scale, **options)


#: Synthetic graphs sized by the part table at hand, as DataFrame code and SQL.
SYNTHETIC: dict[str, tuple[Callable[[SparkSession, str], DataFrame], str]] = {
    **{f"uniform_d{k}": ((lambda k: lambda s, d: g.uniform(s, _n(s, d), k))(k), g.uniform_sql(PARTS, k)) for k in (8, 10, 16, 32, 50, 100)},
    "rmat": (_rmat, g.rmat_sql(SCALE, _m(SCALE))),
    "rmat_two_way": (lambda s, d: _rmat(s, d, symmetric=True), g.rmat_sql(SCALE, _m(SCALE), symmetric=True)),
    "grid8": (lambda s, d: g.grid(s, math.isqrt(_n(s, d)), 8), g.grid_sql(SIDE, 8)),
    "grid16": (lambda s, d: g.grid(s, math.isqrt(_n(s, d)), 16), g.grid_sql(SIDE, 16)),
    "clique": (lambda s, d: g.clique_chain(s, max(1, _n(s, d) // 160), 20), g.clique_chain_sql(CLIQUES, 20)),
}
ALL = GRAPHS | SYNTHETIC

#: The same classes of graph with an edge for every row of lineitem, for searches.
DRAWN: dict[str, tuple[Callable[[SparkSession, str], DataFrame], str]] = {
    **{f"uniform_d{k}": ((lambda k: lambda s, d: line_uniform(s, d, k))(k), line_uniform_sql(k)) for k in (8, 10, 16, 32, 50, 100)},
    "rmat": (line_rmat, line_rmat_sql()),
    "rmat_two_way": (lambda s, d: line_rmat(s, d, symmetric=True), line_rmat_sql(symmetric=True)),
}
SEARCHED = ALL | DRAWN


def bfs(spark: SparkSession, d: str, graph: str, **options) -> DataFrame:
    return search(SEARCHED[graph][0](spark, d), 0, Options(**({"method": "bitmap"} | options))).tree


for name, (build, sql) in GRAPHS.items():
    add(f"edges_{name}", build, sql)
for name, (build, sql) in SYNTHETIC.items():
    add(
        f"gen_{name}_degrees",
        lambda s, d, b=build: b(s, d).groupBy("src").agg(F.count("*").alias("degree"), F.min("dst").alias("least"), F.max("dst").alias("most")),
        f"SELECT src, count(*) AS degree, min(dst) AS least, max(dst) AS most FROM ({sql}) GROUP BY src",
    )
for name in ALL:
    if name != "conv_chain":
        add(f"bfs_{name}", lambda s, d, n=name: bfs(s, d, n), oracle.tree(SEARCHED[name][1]))

# Methods, variants and baselines on one graph: one tree for all of them.
_VARIANTS: dict[str, dict] = {
    "m1_plain": {"method": "plain"},
    "m2_bitmap_broadcast": {"bitmap": "broadcast"},
    "m2_bitmap_partitioned": {"bitmap": "partitioned"},
    "m2a_bitmap_unchecked": {"check_first": False},
    "m3_hash_owners": {"method": "owner", "owners": 4, "owner_fn": "hash"},
    "m3b_forced_channels": {"method": "owner", "owners": 1, "force_channels": True},
    "m3c_batched": {"method": "owner", "owners": 4, "combine": False, "batch": 16},
    "m3c_unbatched": {"method": "owner", "owners": 4, "combine": False, "batch": 1},
    "m3d_combined": {"method": "owner", "owners": 4, "combine": True},
    "m3e_checked_at_sender": {"method": "owner", "owners": 4, "check_remote": True},
    "b5_shared_bitmap_no_channels": {"bitmap": "partitioned", "owners": 4},
    **{f"owners_{k}": {"method": "owner", "owners": k} for k in OWNERS},
}
for name, options in _VARIANTS.items():
    add(f"{name}_part_supp", lambda s, d, o=options: bfs(s, d, "part_supp", **o), oracle.tree(GRAPHS["part_supp"][1]))
add("m4_auto_part_supp", lambda s, d: methods.bfs_auto(GRAPHS["part_supp"][0](s, d), 0).tree, oracle.tree(GRAPHS["part_supp"][1]))
add("b1_sequential_order_part", lambda s, d: methods.bfs_sequential(GRAPHS["order_part"][0](s, d), 0).tree, oracle.tree(GRAPHS["order_part"][1]))
add("parent_rule_max", lambda s, d: bfs(s, d, "part_supp", parent_rule="max"), oracle.tree(GRAPHS["part_supp"][1], parent="max"))
add("parent_rule_any_levels", lambda s, d: bfs(s, d, "part_supp", parent_rule="any").select("graph_id", "v", "level"), f"SELECT graph_id, v, level FROM ({oracle.tree(GRAPHS['part_supp'][1])})")
add(
    "parent_rule_local_first",
    lambda s, d: bfs(s, d, "knn8", method="owner", owners=4, parent_rule="local_first"),
    f"""{oracle.reach(GRAPHS["knn8"][1])}, z AS (SELECT ceil({SIZE} / 4.0)::BIGINT AS ns)
      SELECT b.graph_id, b.v, b.level, arg_min(p.v, (p.v // ns <> b.v // ns)::BIGINT * 1000000000 + p.v) AS parent FROM b CROSS JOIN z
        LEFT JOIN (SELECT e.dst, q.v, q.level FROM e JOIN b q ON q.v = e.src) p ON p.dst = b.v AND p.level = b.level - 1 GROUP BY b.graph_id, b.v, b.level""",
)
add(
    "b9_recursive_levels",
    lambda s, d: methods.bfs_recursive_sql(GRAPHS["geo_tree"][0](s, d), 0, 3),
    f"SELECT v, level FROM ({oracle.tree(GRAPHS['geo_tree'][1])}) WHERE level <= 3",
)
_ROOTS3 = "SELECT 0::BIGINT AS graph_id, unnest([0, 5, 9])::BIGINT AS v"
add(
    "m7_multi_source",
    lambda s, d: methods.bfs_multi(GRAPHS["knn8"][0](s, d), [0, 5, 9]).tree,
    f"""WITH RECURSIVE t AS MATERIALIZED ({oracle.tree(GRAPHS["knn8"][1], _ROOTS3)}), p(v, level, root) AS (SELECT v, level, v FROM t WHERE level = 0
      UNION ALL SELECT t.v, t.level, p.root FROM t JOIN p ON t.parent = p.v AND t.level = p.level + 1) SELECT t.graph_id, t.v, t.level, t.parent, p.root FROM t JOIN p ON p.v = t.v""",
)


def picked(s: SparkSession, d: str) -> DataFrame:
    return methods.pick_roots(GRAPHS["part_supp"][0](s, d), 4)


add("pick_roots", picked, f"SELECT v FROM (SELECT DISTINCT src AS v FROM ({GRAPHS['part_supp'][1]})) ORDER BY md5('42|' || v::VARCHAR), v LIMIT 4")

# Concurrent searches.
_CONV_ROOTS = "SELECT graph_id, min(src) AS v FROM e GROUP BY graph_id"


def _many_conv(s: SparkSession, d: str, mode: str) -> DataFrame:
    edges = GRAPHS["conv_chain"][0](s, d)
    return methods.bfs_many(edges, edges.groupBy("graph_id").agg(F.min("src").alias("v")), mode=mode).tree


for mode in ("lockstep", "isolated"):
    add(f"many_conv_{mode}", lambda s, d, m=mode: _many_conv(s, d, m), oracle.tree(GRAPHS["conv_chain"][1], _CONV_ROOTS))


def _segments(s: SparkSession, d: str) -> DataFrame:
    """A graph of customers and parts for each market segment."""
    n = load(s, d, "customer").count()
    names = load(s, d, "customer", "c_custkey", "c_mktsegment")
    own = load(s, d, "orders", "o_orderkey", "o_custkey").join(names, F.col("o_custkey") == F.col("c_custkey"))
    lines = load(s, d, "lineitem", "l_orderkey", "l_partkey").join(own, F.col("l_orderkey") == F.col("o_orderkey"))
    e = lines.select(F.ascii("c_mktsegment").cast("long").alias("graph_id"), F.col("o_custkey").alias("src"), (F.col("l_partkey") + n).alias("dst")).distinct()
    return e.union(e.select("graph_id", "dst", "src"))


_SEGMENTS = """WITH q AS (SELECT DISTINCT ascii(c_mktsegment)::BIGINT AS graph_id, o_custkey AS src, l_partkey + (SELECT count(*) FROM customer) AS dst
  FROM lineitem JOIN orders ON l_orderkey = o_orderkey JOIN customer ON o_custkey = c_custkey) SELECT graph_id, src, dst FROM q UNION ALL SELECT graph_id, dst, src FROM q"""


def _years(s: SparkSession, d: str) -> DataFrame:
    n = load(s, d, "orders").count()
    own = load(s, d, "orders", "o_orderkey", "o_orderdate")
    lines = load(s, d, "lineitem", "l_orderkey", "l_partkey").join(own, F.col("l_orderkey") == F.col("o_orderkey"))
    e = lines.select(F.year("o_orderdate").cast("long").alias("graph_id"), F.col("l_orderkey").alias("src"), (F.col("l_partkey") + n).alias("dst")).distinct()
    return e.union(e.select("graph_id", "dst", "src"))


_YEARS = """WITH q AS (SELECT DISTINCT year(o_orderdate)::BIGINT AS graph_id, l_orderkey AS src, l_partkey + (SELECT count(*) FROM orders) AS dst
  FROM lineitem JOIN orders ON l_orderkey = o_orderkey) SELECT graph_id, src, dst FROM q UNION ALL SELECT graph_id, dst, src FROM q"""
for name, build, sql in (("many_segment", _segments, _SEGMENTS), ("many_year", _years, _YEARS)):

    def _many(s: SparkSession, d: str, b: Callable = build) -> DataFrame:
        edges = placed(b(s, d))
        return derived.level_histogram(search(edges, edges.groupBy("graph_id").agg(F.min("src").alias("v")), Options(method="bitmap"), prepared=True).tree)

    add(name, _many, oracle.levels(sql, _CONV_ROOTS))


def _many_roots(s: SparkSession, d: str) -> DataFrame:
    roots = picked(s, d).select(F.col("v").alias("graph_id"), "v")
    return derived.level_histogram(methods.bfs_many(GRAPHS["part_supp"][0](s, d), roots, shared_graph=True).tree)


_COPIES = f"SELECT r.v AS graph_id, x.src, x.dst FROM ({GRAPHS['part_supp'][1]}) x, ({SQL['pick_roots']}) r"
add("many_roots", _many_roots, oracle.levels(_COPIES, f"SELECT v AS graph_id, v FROM ({SQL['pick_roots']})"))
add(
    "concurrent_coverage",
    lambda s, d: measures.coverage(_many_conv(s, d, "lockstep"), GRAPHS["conv_chain"][0](s, d)),
    oracle.coverage(GRAPHS["conv_chain"][1], _CONV_ROOTS),
)


# Measures.
def level_metrics(s: SparkSession, d: str, graph: str, owners: int = 4, batch: int = 16) -> DataFrame:
    edges = placed(ALL[graph][0](s, d))
    n = size_of(edges)
    found = search(edges, 0, Options(method="bitmap"), prepared=True, n=n)
    return measures.level_metrics(found.tree, edges, n, owners, batch)


for name in ("part_supp", "order_part", "cust_part", "knn8", "geo_tree", "user_k", "uniform_d8", "rmat", "rmat_two_way"):
    add(f"level_metrics_{name}", lambda s, d, n=name: level_metrics(s, d, n), oracle.level_metrics(ALL[name][1], SIZE))
for owners in (1, 2, 8):
    add(f"channel_metrics_{owners}_owners", lambda s, d, o=owners: level_metrics(s, d, "part_supp", o), oracle.level_metrics(ALL["part_supp"][1], SIZE, owners))


def _coverage(s: SparkSession, d: str, graph: str) -> DataFrame:
    edges = placed(SEARCHED[graph][0](s, d))
    return measures.coverage(search(edges, 0, Options(method="bitmap"), prepared=True).tree, edges)


for name in ("part_supp", "cust_order", "geo_tree", "event_chain", "uniform_d16", "rmat", "clique"):
    add(f"coverage_{name}", lambda s, d, n=name: _coverage(s, d, n), oracle.coverage(SEARCHED[name][1]))
add(
    "check_saving",
    lambda s, d: measures.saving(level_metrics(s, d, "order_part")),
    f"SELECT graph_id, level, CASE WHEN reads = 0 THEN 0.0 ELSE 1 - survivors / reads END::DOUBLE AS saving, survivors - claims AS lost_races FROM ({oracle.level_metrics(ALL['order_part'][1], SIZE)})",
)


def _ablation(s: SparkSession, d: str) -> DataFrame:
    """What each step of optimisation sends and claims, over all levels."""
    total = level_metrics(s, d, "order_part").agg(*(F.sum(c).alias(c) for c in ("reads", "survivors", "claims", "remote_reads", "channel_rows", "channel_rows_checked", "channel_batches")))
    steps = [("plain", "reads"), ("bitmap_unchecked", "reads"), ("bitmap_checked", "survivors"), ("channel_unbatched", "remote_reads"), ("channel_batched", "channel_batches"), ("channel_combined", "channel_rows"), ("channel_combined_checked", "channel_rows_checked"), ("claims", "claims")]
    return total.select(F.inline(F.array(*[F.struct(F.lit(n).alias("step"), F.col(c).alias("messages")) for n, c in steps])))


add(
    "ablation_counts",
    _ablation,
    f"""WITH t AS (SELECT * FROM ({oracle.level_metrics(ALL["order_part"][1], SIZE)})), u AS (SELECT
        sum(reads)::BIGINT AS plain, sum(reads)::BIGINT AS bitmap_unchecked, sum(survivors)::BIGINT AS bitmap_checked, sum(remote_reads)::BIGINT AS channel_unbatched,
        sum(channel_batches)::BIGINT AS channel_batched, sum(channel_rows)::BIGINT AS channel_combined, sum(channel_rows_checked)::BIGINT AS channel_combined_checked, sum(claims)::BIGINT AS claims FROM t)
      UNPIVOT u ON COLUMNS(*) INTO NAME step VALUE messages""",
)


def _sweep(s: SparkSession, graphs: list[tuple[int, DataFrame]]) -> DataFrame:
    out = None
    for key, edges in graphs:
        edges = placed(edges)
        row = measures.coverage(search(edges, 0, Options(method="bitmap"), prepared=True).tree, edges).select(F.lit(key).cast("long").alias("parameter"), "reached", "depth", "m", "m_a")
        out = row if out is None else out.union(row)
    return out


def _sweep_sql(parts: list[tuple[int | str, str]]) -> str:
    return " UNION ALL ".join(f"SELECT ({key})::BIGINT AS parameter, reached, depth, m, m_a FROM ({oracle.coverage(sql)})" for key, sql in parts)


DEGREES, FEWER = (10, 50, 100, 200), (16, 4, 1)


def _by_degree(s: SparkSession, d: str) -> list[tuple[int, DataFrame]]:
    return [(k, g.uniform(s, _n(s, d) // 4, k)) for k in DEGREES]


def _by_n(s: SparkSession, d: str) -> list[tuple[int, DataFrame]]:
    """The same number of edges over fewer or more vertices."""
    return [(_n(s, d) // f, g.uniform(s, _n(s, d) // f, 8 * f)) for f in FEWER]


def _by_scale(s: SparkSession, d: str) -> list[tuple[int, DataFrame]]:
    return [(_scale(_n(s, d)) - less, _rmat(s, d, less)) for less in (4, 2, 0)]


add("degree_sweep", lambda s, d: _sweep(s, [(k, line_uniform(s, d, k)) for k in DEGREES]), _sweep_sql([(k, line_uniform_sql(k)) for k in DEGREES]))
add("sens_n_uniform", lambda s, d: _sweep(s, _by_n(s, d)), _sweep_sql([(f"{PARTS} // {f}", g.uniform_sql(f"({PARTS} // {f})", 8 * f)) for f in FEWER]))
add("sens_n_rmat", lambda s, d: _sweep(s, _by_scale(s, d)), _sweep_sql([(f"{SCALE} - {less}", g.rmat_sql(f"({SCALE} - {less})", _m(SCALE))) for less in (4, 2, 0)]))
add(
    "working_sets",
    lambda s, d: measures.working_sets(s, [1_000_000, 32_000_000], [1, 4]),
    """SELECT n, owners, ceil(ceil(n / owners) / 8)::BIGINT AS bitmap_bytes, (8 * ceil(n / owners))::BIGINT AS parent_bytes
       FROM (SELECT unnest([1000000, 32000000])::BIGINT AS n), (SELECT unnest([1, 4])::BIGINT AS owners)""",
)
_SYSTEMS = "(VALUES " + ", ".join("(" + ", ".join("NULL" if x is None else repr(x) for x in row) + ")" for row in measures.PUBLISHED) + ") p(system, workload, n, m, degree, mes)"
add("published_rates", lambda s, d: measures.published_rates(s), f"SELECT system, workload, n::BIGINT AS n, m::BIGINT AS m, degree::INTEGER AS degree, mes::INTEGER AS mes FROM {_SYSTEMS}")
_REPORTED = "(VALUES " + ", ".join(f"('{row[0]}', '{row[1]}', {row[5]}, {row[6]})" for row in measures.REPORTED) + ") r(method, workload, m_a, seconds)"
add(
    "reported_ratios",
    lambda s, d: measures.compared(measures.reported_runs(s), s).select("method", "workload", "system", "own_mes", "mes", "ratio"),
    f"SELECT method, workload, system, own_mes, mes::INTEGER AS mes, own_mes / mes AS ratio FROM (SELECT method, workload, m_a::BIGINT / seconds::DOUBLE / 1e6 AS own_mes FROM {_REPORTED}) JOIN {_SYSTEMS} USING (workload)",
)
add(
    "scalability_labels",
    lambda s, d: measures.speedup(measures.reported_runs(s, sweep=True)).groupBy("method").agg(F.avg("slope").alias("mean_slope")).select("method", "mean_slope", measures.scalability_label(F.col("mean_slope")).alias("label")),
    """SELECT method, avg(slope) AS mean_slope, CASE WHEN avg(slope) >= 0.5 THEN 'good' WHEN avg(slope) >= 0.2 THEN 'moderate' ELSE 'poor' END AS label FROM (
         SELECT method, (rate / first(rate) OVER w - lag(rate / one) OVER w) / (threads - lag(threads) OVER w) AS slope
         FROM (SELECT method, threads, 1e6::DOUBLE / (1.0::DOUBLE / x) AS rate, 1e6::DOUBLE AS one FROM (VALUES """
    + ", ".join(f"('{m}', {t}, {x}::DOUBLE)" for m, most in measures.REPORTED_SPEEDUPS for t, x in ((1, 1), (64, most)))
    + """) v(method, threads, x)) WINDOW w AS (PARTITION BY method ORDER BY threads)) GROUP BY method""",
)
add(
    "probe_reads",
    lambda s, d: load(s, d, "lineitem", "l_partkey").join(load(s, d, "part", "p_partkey", "p_size"), F.col("l_partkey") == F.col("p_partkey")).agg(F.count("*").alias("reads"), F.sum("p_size").alias("total")),
    "SELECT count(*) AS reads, sum(p_size)::BIGINT AS total FROM lineitem JOIN part ON l_partkey = p_partkey",
)
_LOOKUPS = {"supplier": ("l_suppkey", "s_suppkey"), "part": ("l_partkey", "p_partkey"), "orders": ("l_orderkey", "o_orderkey")}


def _lookups(s: SparkSession, d: str) -> DataFrame:
    """The same reads against tables of rising size."""
    out = []
    for table, (ask, key) in _LOOKUPS.items():
        held = load(s, d, table, key).withColumnRenamed(key, "k")
        asked = load(s, d, "lineitem", ask).withColumnRenamed(ask, "k").join(held, "k").agg(F.count("*").alias("reads"), F.sum("k").alias("total"))
        out.append(asked.crossJoin(held.agg(F.count("*").alias("rows"))).select(F.lit(table).alias("read"), "rows", "reads", "total"))
    return out[0].union(out[1]).union(out[2])


add(
    "probe_reads_sweep",
    _lookups,
    " UNION ALL ".join(f"SELECT '{t}' AS read, (SELECT count(*) FROM {t}) AS rows, count(*) AS reads, sum({a})::BIGINT AS total FROM lineitem JOIN {t} ON {a} = {k}" for t, (a, k) in _LOOKUPS.items()),
)
for partial in (True, False):
    add(
        f"probe_counters_{'partial' if partial else 'raw'}",
        lambda s, d, p=partial: measures.probe_counters(load(s, d, "lineitem", "l_orderkey"), "l_orderkey", partial=p),
        "SELECT l_orderkey % 1048576 AS slot, count(*) AS n FROM lineitem GROUP BY 1",
    )


def _validated(s: SparkSession, d: str) -> DataFrame:
    edges = GRAPHS["part_supp"][0](s, d)
    return validate_tree(search(edges, 0, Options(method="owner", owners=4)).tree, edges)


add(
    "validate_tree",
    _validated,
    """SELECT unnest(['roots are at level 0 without parent', 'only roots have no parent', 'parents are edges', 'parents are one level up',
      'edges lead at most one level down', 'the reached set is closed', 'vertices stand once', 'parents are the least ones']) AS rule, 0::BIGINT AS violations""",
)

# Operators built on the search.
add("bfs_part_supp_levels", lambda s, d: derived.level_histogram(bfs(s, d, "part_supp", method="plain")), oracle.levels(GRAPHS["part_supp"][1]))
add("tree_shape", lambda s, d: derived.shape(bfs(s, d, "cust_part")), f"SELECT graph_id, max(level) AS eccentricity, max(vertices) AS width, sum(vertices)::BIGINT AS reached FROM ({oracle.levels(GRAPHS['cust_part'][1])}) GROUP BY graph_id")
add("khop_2", lambda s, d: derived.khop(GRAPHS["order_part"][0](s, d), 0, 2), f"SELECT v, level FROM ({oracle.tree(GRAPHS['order_part'][1])}) WHERE level <= 2")
add(
    "distance_0_to_400",
    lambda s, d: derived.shortest_path(GRAPHS["knn8"][0](s, d), 0, 400).agg(F.count("*").alias("vertices"), F.min("v").alias("least"), F.max("step").alias("steps")),
    f"""WITH RECURSIVE t AS MATERIALIZED ({oracle.tree(GRAPHS["knn8"][1])}), p(v, parent, level) AS (SELECT v, parent, level FROM t WHERE v = 400 UNION ALL SELECT t.v, t.parent, t.level FROM t JOIN p ON t.v = p.parent)
      SELECT count(*) AS vertices, min(v) AS least, max(level) AS steps FROM p""",
)
_PATH_SQL = f"""WITH RECURSIVE t AS MATERIALIZED ({oracle.tree(GRAPHS["knn8"][1])}), p(v, parent, level) AS (SELECT v, parent, level FROM t WHERE v = 400 UNION ALL SELECT t.v, t.parent, t.level FROM t JOIN p ON t.v = p.parent)"""
add("shortest_path_0_to_400", lambda s, d: derived.shortest_path(GRAPHS["knn8"][0](s, d), 0, 400), f"{_PATH_SQL} SELECT level AS step, v FROM p")


def _distances(s: SparkSession, d: str) -> DataFrame:
    edges = placed(GRAPHS["part_supp"][0](s, d))
    rows = [(t, derived.distance(edges, 0, t), derived.reachable(edges, 0, t)) for t in (0, 1, 7, 10**9)]
    return s.createDataFrame(rows, "target long, distance int, reachable boolean")


add(
    "distances_from_0",
    _distances,
    f"SELECT target, level AS distance, level IS NOT NULL AS reachable FROM (SELECT unnest([0, 1, 7, 1000000000])::BIGINT AS target) LEFT JOIN ({oracle.tree(GRAPHS['part_supp'][1])}) ON v = target",
)
for name in ("cust_order", "doc_line", "page_href"):
    add(
        f"components_{name}",
        lambda s, d, n=name: derived.components(GRAPHS[n][0](s, d)).groupBy("component").agg(F.count("*").alias("size")),
        f"""WITH RECURSIVE e AS (SELECT src, dst FROM ({GRAPHS[name][1]})), c(v, component) USING KEY (v) AS (
              SELECT src, min(least(src, dst)) FROM e GROUP BY src
              UNION SELECT e.src, min(c.component) FROM c JOIN e ON e.dst = c.v JOIN recurring.c o ON o.v = e.src WHERE c.component < o.component GROUP BY e.src)
            SELECT component, count(*) AS size FROM c GROUP BY component""",
    )
add(
    "find_within_3",
    lambda s, d: derived.find_within(GRAPHS["order_part"][0](s, d), 0, 3, load(s, d, "orders", "o_orderkey", "o_orderpriority", "o_totalprice").withColumnRenamed("o_orderkey", "v"), F.col("o_orderpriority").like("1%")).select("v", "level", "o_totalprice"),
    f"SELECT v, level, o_totalprice FROM ({oracle.tree(GRAPHS['order_part'][1])}) JOIN orders ON o_orderkey = v WHERE level <= 3 AND o_orderpriority LIKE '1%'",
)
add(
    "bfs_edge_filter",
    lambda s, d: methods.bfs_plain(GRAPHS["part_supp"][0](s, d), 0, edge_filter=(F.col("src") + F.col("dst")) % 3 != 0).tree,
    oracle.tree(f"SELECT * FROM ({GRAPHS['part_supp'][1]}) WHERE (src + dst) % 3 <> 0"),
)
add(
    "bfs_vertex_filter",
    lambda s, d: methods.bfs_bitmap(GRAPHS["part_supp"][0](s, d), 0, vertex_filter=F.col("v") % 5 != 1).tree,
    oracle.tree(f"SELECT * FROM ({GRAPHS['part_supp'][1]}) WHERE dst % 5 <> 1"),
)


def _weighted(s: SparkSession, d: str) -> DataFrame:
    return GRAPHS["knn8"][0](s, d).withColumn("weight", (1 + (F.col("src") * 7 + F.col("dst") * 13) % 10).cast("double"))


_COST_SQL = f"""WITH RECURSIVE e AS (SELECT src, dst, (1 + (src * 7 + dst * 13) % 10)::DOUBLE AS w FROM ({GRAPHS["knn8"][1]})), c(v, cost) USING KEY (v) AS (
    SELECT 0::BIGINT, 0::DOUBLE UNION SELECT e.dst, min(c.cost + e.w) FROM c JOIN e ON e.src = c.v LEFT JOIN recurring.c o ON o.v = e.dst
    WHERE o.v IS NULL OR c.cost + e.w < o.cost GROUP BY e.dst) SELECT v, cost FROM c"""
add("uniform_cost", lambda s, d: derived.uniform_cost(_weighted(s, d), 0), _COST_SQL)
add("best_first_cost", lambda s, d: derived.uniform_cost(_weighted(s, d), 0, priority=lambda v, cost: cost), _COST_SQL)
add(
    "tree_paths",
    lambda s, d: (lambda t: derived.paths(t, 3).select("v", F.array_join(F.transform("path", lambda x: x.cast("string")), ">").alias("path")))(bfs(s, d, "geo_tree")),
    f"""WITH RECURSIVE t AS MATERIALIZED ({oracle.tree(GRAPHS["geo_tree"][1])}), p(v, level, path) AS (SELECT v, level, v::VARCHAR FROM t WHERE level = 0
      UNION ALL SELECT t.v, t.level, p.path || '>' || t.v::VARCHAR FROM t JOIN p ON t.parent = p.v AND t.level = p.level + 1) SELECT v, path FROM p""",
)


def _revenue(s: SparkSession, d: str) -> DataFrame:
    n = load(s, d, "customer").count()
    tree = bfs(s, d, "geo_tree").where("level = 3").select((F.col("v") - 30 - n).alias("o_orderkey"), "level")
    lines = load(s, d, "lineitem", "l_orderkey", "l_quantity")
    return tree.join(lines, F.col("o_orderkey") == F.col("l_orderkey")).groupBy("level").agg(F.count("*").alias("lines"), F.sum(F.col("l_quantity").cast("long")).alias("quantity"))


add(
    "tree_revenue_by_level",
    _revenue,
    f"""SELECT level, count(*) AS lines, sum(l_quantity::BIGINT)::BIGINT AS quantity FROM ({oracle.tree(GRAPHS["geo_tree"][1])}) t
      JOIN lineitem ON l_orderkey = t.v - 30 - (SELECT count(*) FROM customer) WHERE level = 3 GROUP BY level""",
)


# What the channel did send, and measured rates: the latter depend on the clock, so
# they have no SQL.
def _observed(s: SparkSession, d: str, **options) -> DataFrame:
    edges = placed(GRAPHS["part_supp"][0](s, d))
    found = search(edges, 0, Options(method="owner", owners=4, **options), prepared=True)
    rows = [(r["level"], r["reads"], r["tuples"], r["packets"]) for r in found.observed]
    return s.createDataFrame(rows, "level int, reads long, tuples long, packets long")


for name, options, packets in (("batched", {"combine": False, "batch": 16}, "channel_batches"), ("unbatched", {"combine": False}, "remote_reads"), ("combined", {}, "channel_rows")):
    add(
        f"channel_observed_{name}",
        lambda s, d, o=options: _observed(s, d, **o),
        f"SELECT level, reads, remote_reads AS tuples, {packets} AS packets FROM ({oracle.level_metrics(ALL['part_supp'][1], SIZE)})",
    )


def timed(edges: DataFrame, method: str, graph: str, threads: int, options: Options = Options(method="bitmap")) -> tuple:
    """A row of RUNS: one search from a random root over edges placed before."""
    own = placed(edges)
    root = methods.pick_roots(own, 1).first()[0]
    found = search(own, root, options, prepared=True)
    row = measures.coverage(found.tree, own).first()
    return method, graph, threads, found.n, row["m"], row["m_a"], found.seconds


THREADS = (1, 2, 4, 8)


def _thread_runs(s: SparkSession, d: str, threads: tuple[int, ...] = THREADS) -> DataFrame:
    """One search by so many tasks at a time, on both classes of graph. A graph is
    made, its root picked and what is reached counted once for all of them."""
    out = []
    ensure_checkpoints(s)
    for name, build in (("uniform", lambda: g.uniform(s, _n(s, d), 8)), ("rmat", lambda: _rmat(s, d))):
        made = build().dropDuplicates(["graph_id", "src", "dst"]).checkpoint()
        root = methods.pick_roots(made, 1).first()[0]
        seen = None
        for t in threads:
            found = search(placed(made, parts=t, dedup=False), root, Options(method="bitmap"), prepared=True)
            seen = seen or measures.coverage(found.tree, made).first()
            out.append(("bitmap", name, t, found.n, seen["m"], seen["m_a"], found.seconds))
    return s.createDataFrame(out, measures.RUNS)


def _owner_runs(s: SparkSession, d: str) -> DataFrame:
    return s.createDataFrame([timed(g.uniform(s, _n(s, d), 8), "owner", "uniform", k, Options(method="owner", owners=k)) for k in OWNERS], measures.RUNS)


def _series(s: SparkSession, name: str, graphs: list[tuple[int, DataFrame]]) -> DataFrame:
    return s.createDataFrame([timed(e, "bitmap", name, 0) for _, e in graphs], measures.RUNS)


def _concurrent(s: SparkSession, d: str) -> DataFrame:
    """Edges a second of 1, 2, 4, 8 searches at a time, from random roots."""
    edges = placed(GRAPHS["part_supp"][0](s, d))
    degrees = edges.groupBy(F.col("src").alias("v")).agg(F.count("*").alias("degree")).checkpoint()
    out = []
    for k in THREADS:
        roots = methods.pick_roots(edges, k).select(F.col("v").alias("graph_id"), "v")
        began = time.time()
        tree = methods.bfs_many(edges, roots, shared_graph=True).tree
        wall = time.time() - began
        m_a = tree.join(degrees, "v").agg(F.sum("degree")).first()[0]
        out.append((k, m_a, wall, m_a / wall))
    return s.createDataFrame(out, "searches int, m_a long, seconds double, edges_per_s double")


def _channel_cost(s: SparkSession, d: str) -> DataFrame:
    """Seconds and nanoseconds a tuple of the ways to send over a channel."""
    edges = placed(GRAPHS["part_supp"][0](s, d))
    out = []
    for name, options in (("unbatched", {"combine": False}), ("batched", {"combine": False, "batch": 16}), ("combined", {})):
        found = search(edges, 0, Options(method="owner", owners=4, **options), prepared=True)
        tuples = sum(r["tuples"] for r in found.observed)
        out.append((name, tuples, sum(r["packets"] for r in found.observed), found.seconds, 1e9 * found.seconds / max(1, tuples)))
    return s.createDataFrame(out, "channel string, tuples long, packets long, seconds double, ns_a_tuple double")


add("rates_by_threads", lambda s, d: measures.speedup(_thread_runs(s, d)))
add("rates_by_owners", lambda s, d: measures.speedup(_owner_runs(s, d)))
add("rates_by_degree", lambda s, d: measures.sensitivity(_series(s, "uniform", _by_degree(s, d)), "m"))
add("rates_by_n_uniform", lambda s, d: measures.sensitivity(_series(s, "uniform", _by_n(s, d)), "n"))
add("rates_by_n_rmat", lambda s, d: measures.sensitivity(_series(s, "rmat", _by_scale(s, d)), "n"))
add("rates_against_published", lambda s, d: measures.compared(_thread_runs(s, d, (8,)), s))
add("concurrent_throughput", _concurrent)
add("channel_cost", _channel_cost)
