"""Queries for the relational surface around the searches, with SQL."""

from __future__ import annotations

import uuid
from collections.abc import Callable

from pyspark.sql import DataFrame, SparkSession, Window
from pyspark.sql import functions as F

from frontier.functions import catalogue as fn
from frontier.operators import bitmap as bits
from frontier.operators.owner import batched, owner_of
from frontier.operators.search import placed, size_of
from frontier.plans import oracle
from frontier.plans.searches import GRAPHS, _n, bfs, level_metrics
from frontier.plans.session import ensure_checkpoints
from frontier.sources import files
from frontier.sources.tables import load
from frontier.streaming import windows

QUERIES: dict[str, Callable[[SparkSession, str], DataFrame]] = {}
SQL: dict[str, str] = {}


def add(name: str, run: Callable[[SparkSession, str], DataFrame], sql: str | None = None) -> None:
    QUERIES[name] = run
    if sql:
        SQL[name] = sql


PS, OP = GRAPHS["part_supp"][1], GRAPHS["order_part"][1]
TREE = oracle.tree(PS)


def ps(s: SparkSession, d: str) -> DataFrame:
    return GRAPHS["part_supp"][0](s, d)


def tree(s: SparkSession, d: str) -> DataFrame:
    return bfs(s, d, "part_supp")


def frontier(s: SparkSession, d: str) -> DataFrame:
    """The vertices one step from the root."""
    return ps(s, d).where("src = 0").select(F.col("dst").alias("v"))


FRONT = f"SELECT dst AS v FROM ({PS}) WHERE src = 0"

# Scans, sources and sinks.
add("scan_lineitem_cols", lambda s, d: load(s, d, "lineitem", "l_orderkey", "l_quantity").where("l_quantity > 49"), "SELECT l_orderkey, l_quantity FROM lineitem WHERE l_quantity > 49")


def _round_trip(s: SparkSession, d: str, form: str) -> DataFrame:
    ensure_checkpoints(s)
    path = f"{s.sparkContext.getCheckpointDir()}/edges-{uuid.uuid4().hex}"
    files.write_edges(GRAPHS["geo_tree"][0](s, d), path, form)
    return files.read_edges(s, path, form)


for form in ("csv", "json", "orc", "parquet"):
    add(f"roundtrip_{form}", lambda s, d, f=form: _round_trip(s, d, f), GRAPHS["geo_tree"][1])


def _tree_by_level(s: SparkSession, d: str) -> DataFrame:
    ensure_checkpoints(s)
    path = f"{s.sparkContext.getCheckpointDir()}/tree-{uuid.uuid4().hex}"
    files.write_tree(tree(s, d), path)
    return files.read_tree(s, path).where("level = 2").select("v", "parent")


add("tree_by_level", _tree_by_level, f"SELECT v, parent FROM ({TREE}) WHERE level = 2")

# Projections, filters and predicates.
add(
    "vertex_ids",
    lambda s, d: load(s, d, "nation").select((F.col("n_nationkey").cast("long") + 5).alias("v"), F.lit("nation").alias("kind"), F.col("n_name").alias("key")),
    "SELECT n_nationkey::BIGINT + 5 AS v, 'nation' AS kind, n_name AS key FROM nation",
)
add(
    "filter_vertices",
    lambda s, d: load(s, d, "part").where("p_size between 10 and 20 and p_brand like 'Brand#1%' and not (p_type <=> null) and p_partkey not in (1, 2, 3) and p_name rlike '[a-e]'").select(
        "p_partkey", F.when(F.col("p_retailprice") > 1000, "high").otherwise("low").alias("price")
    ),
    "SELECT p_partkey, CASE WHEN p_retailprice > 1000 THEN 'high' ELSE 'low' END AS price FROM part WHERE p_size BETWEEN 10 AND 20 AND p_brand LIKE 'Brand#1%' AND p_type IS NOT NULL AND p_partkey NOT IN (1, 2, 3) AND regexp_matches(p_name, '[a-e]')",
)


def _bit_test(s: SparkSession, d: str) -> DataFrame:
    seen = frontier(s, d).select(F.lit(0).cast("long").alias("graph_id"), "v")
    asked = s.range(0, 70_000, 7).select(F.lit(0).cast("long").alias("graph_id"), F.col("id").alias("v")).union(seen)
    return bits.unvisited(asked, bits.build(seen), True).select("v")


add("bit_test", _bit_test, f"SELECT range AS v FROM range(0, 70000, 7) WHERE range NOT IN ({FRONT})")
add(
    "hash_sample",
    lambda s, d: load(s, d, "customer", "c_custkey").where(F.conv(F.substring(F.md5(F.col("c_custkey").cast("string").cast("binary")), 1, 8), 16, 10).cast("long") % 10 == 0),
    "SELECT c_custkey FROM customer WHERE ('0x' || substr(md5(c_custkey::VARCHAR), 1, 8))::BIGINT % 10 = 0",
)

# Joins.
_EXPAND = f"SELECT e.dst AS v, e.src AS u FROM ({FRONT}) f JOIN ({PS}) e ON e.src = f.v"


def _expand(s: SparkSession, d: str, broadcast: bool) -> DataFrame:
    f = frontier(s, d)
    return ps(s, d).join(F.broadcast(f) if broadcast else f.hint("merge"), F.col("src") == F.col("v")).select(F.col("dst").alias("v"), F.col("src").alias("u"))


add("join_expand", lambda s, d: _expand(s, d, False), _EXPAND)
add("join_expand_broadcast", lambda s, d: _expand(s, d, True), _EXPAND)
add("join_anti_unvisited", lambda s, d: _expand(s, d, True).select("v").distinct().join(frontier(s, d), "v", "left_anti"), f"SELECT DISTINCT v FROM ({_EXPAND}) WHERE v NOT IN ({FRONT})")
add("join_semi_frontier", lambda s, d: ps(s, d).join(frontier(s, d).withColumnRenamed("v", "src"), "src", "left_semi").select("src", "dst"), f"SELECT src, dst FROM ({PS}) WHERE src IN ({FRONT})")
add(
    "dense_tree",
    lambda s, d: s.range(20_000).select(F.col("id").alias("v")).join(bfs(s, d, "order_part").select("v", "level", "parent"), "v", "left").withColumn("reached", F.col("level").isNotNull()),
    f"SELECT r.range AS v, t.level, t.parent, t.level IS NOT NULL AS reached FROM range(20000) r LEFT JOIN ({oracle.tree(OP)}) t ON t.v = r.range",
)
add(
    "join_full_outer",
    lambda s, d: load(s, d, "customer", "c_custkey").where("c_custkey < 1000").join(load(s, d, "orders", "o_custkey").distinct().where("o_custkey >= 500"), F.col("c_custkey") == F.col("o_custkey"), "full"),
    "SELECT c_custkey, o_custkey FROM (SELECT c_custkey FROM customer WHERE c_custkey < 1000) FULL JOIN (SELECT DISTINCT o_custkey FROM orders WHERE o_custkey >= 500) ON c_custkey = o_custkey",
)
add(
    "join_theta",
    lambda s, d: load(s, d, "region", "r_regionkey").join(load(s, d, "nation", "n_nationkey"), F.col("n_nationkey") < F.col("r_regionkey") * 4),
    "SELECT r_regionkey, n_nationkey FROM region JOIN nation ON n_nationkey < r_regionkey * 4",
)


def _range_events(s: SparkSession, d: str) -> DataFrame:
    """Purchases and the views of the half hour before, found by hour bins: an
    equality on the bin or the bin before, and the exact condition on top."""
    e = load(s, d, "events", "event_id", "ts", "event_type").withColumn("second", F.unix_seconds(F.col("ts").cast("timestamp")))
    kinds = e.select("event_type").distinct().orderBy("event_type").limit(2)
    first, second = kinds.agg(F.min("event_type"), F.max("event_type")).first()
    left = e.where(F.col("event_type") == first).select(F.col("event_id").alias("a"), F.col("second").alias("at"), F.explode(F.array(F.floor(F.col("second") / 1800), F.floor(F.col("second") / 1800) - 1)).alias("bin"))
    right = e.where(F.col("event_type") == second).select(F.col("event_id").alias("b"), F.col("second").alias("bt"), F.floor(F.col("second") / 1800).alias("bin"))
    return left.join(right, "bin").where("bt between at - 1800 and at").select("a", "b")


_KINDS = "SELECT event_type FROM (SELECT DISTINCT event_type FROM events ORDER BY 1 LIMIT 2)"
add(
    "join_range_events",
    _range_events,
    f"""WITH k AS ({_KINDS}), e AS (SELECT event_id, event_type, floor(epoch(ts))::BIGINT AS t FROM events)
      SELECT x.event_id AS a, y.event_id AS b FROM e x JOIN e y ON y.t BETWEEN x.t - 1800 AND x.t WHERE x.event_type = (SELECT min(event_type) FROM k) AND y.event_type = (SELECT max(event_type) FROM k)""",
)


def _asof(s: SparkSession, d: str) -> DataFrame:
    """The last event of a customer's number at or before each order, by one
    ordered union instead of a join."""
    users = load(s, d, "events", "user_id", "ts", "event_id").select(F.col("user_id").alias("k"), "ts", F.lit(0).alias("side"), "event_id", F.lit(None).cast("long").alias("o_orderkey"))
    orders = load(s, d, "orders", "o_custkey", "o_orderdate", "o_orderkey").select(F.col("o_custkey").alias("k"), F.col("o_orderdate").alias("ts"), F.lit(1).alias("side"), F.lit(None).cast("long").alias("event_id"), "o_orderkey")
    w = Window.partitionBy("k").orderBy("ts", "side", "event_id").rowsBetween(Window.unboundedPreceding, 0)
    both = users.union(orders).withColumn("last_event", F.last("event_id", ignorenulls=True).over(w))
    return both.where("side = 1").select("o_orderkey", "last_event")


add(
    "join_asof_events",
    _asof,
    """SELECT o_orderkey, last_event FROM (SELECT o_orderkey, side, last_value(event_id IGNORE NULLS) OVER (PARTITION BY k ORDER BY ts, side, event_id ROWS BETWEEN UNBOUNDED PRECEDING AND CURRENT ROW) AS last_event
       FROM (SELECT user_id AS k, ts, 0 AS side, event_id, NULL::BIGINT AS o_orderkey FROM events UNION ALL SELECT o_custkey, o_orderdate, 1, NULL, o_orderkey FROM orders)) WHERE side = 1""",
)
add(
    "edges_weighted_copurchase",
    lambda s, d: (lambda l: l.alias("x").join(l.alias("y"), "l_orderkey").where("x.l_partkey < y.l_partkey").groupBy(F.col("x.l_partkey").alias("src"), F.col("y.l_partkey").alias("dst")).agg(F.count("*").alias("weight")).where("weight > 1"))(load(s, d, "lineitem", "l_orderkey", "l_partkey").distinct()),
    """WITH l AS (SELECT DISTINCT l_orderkey, l_partkey FROM lineitem) SELECT x.l_partkey AS src, y.l_partkey AS dst, count(*) AS weight FROM l x JOIN l y USING (l_orderkey)
       WHERE x.l_partkey < y.l_partkey GROUP BY 1, 2 HAVING count(*) > 1""",
)


def _lateral(s: SparkSession, d: str) -> DataFrame:
    load(s, d, "customer", "c_custkey", "c_nationkey").createOrReplaceTempView("lateral_customer")
    load(s, d, "nation", "n_nationkey").createOrReplaceTempView("lateral_nation")
    return s.sql("SELECT n_nationkey, t.c_custkey FROM lateral_nation, LATERAL (SELECT c_custkey FROM lateral_customer WHERE c_nationkey = n_nationkey ORDER BY c_custkey LIMIT 3) t")


add("lateral_topk_neighbours", _lateral, "SELECT n_nationkey, c_custkey FROM (SELECT c_nationkey AS n_nationkey, c_custkey, row_number() OVER (PARTITION BY c_nationkey ORDER BY c_custkey) AS k FROM customer) WHERE k <= 3 AND n_nationkey IN (SELECT n_nationkey FROM nation)")

# Aggregates.
add("claim_min_parent", lambda s, d: _expand(s, d, True).groupBy("v").agg(F.min("u").alias("parent")), f"SELECT v, min(u) AS parent FROM ({_EXPAND}) GROUP BY v")
add(
    "parent_rules",
    lambda s, d: _expand(s, d, True).groupBy("v").agg(F.min("u").alias("least"), F.max("u").alias("most"), F.min_by("u", F.col("u") % 7 * 1_000_000 + F.col("u")).alias("by"), F.max_by("u", F.col("u") % 7 * 1_000_000 + F.col("u")).alias("by_most")),
    f"SELECT v, min(u) AS least, max(u) AS most, arg_min(u, u % 7 * 1000000 + u) AS by, arg_max(u, u % 7 * 1000000 + u) AS by_most FROM ({_EXPAND}) GROUP BY v",
)
_DEGREES = f"SELECT src, count(*) AS degree FROM ({PS}) GROUP BY src"


def degrees(s: SparkSession, d: str) -> DataFrame:
    return ps(s, d).groupBy("src").agg(F.count("*").alias("degree"))


add(
    "degree_stats",
    lambda s, d: degrees(s, d).agg(F.sum("degree").alias("total"), F.min("degree").alias("least"), F.max("degree").alias("most"), F.expr("percentile(degree, 0.5)").alias("median"), F.round(F.stddev_pop("degree"), 6).alias("spread")),
    f"SELECT sum(degree)::BIGINT AS total, min(degree) AS least, max(degree) AS most, quantile_cont(degree, 0.5)::DOUBLE AS median, round(stddev_pop(degree), 6) AS spread FROM ({_DEGREES})",
)
add("degree_histogram", lambda s, d: degrees(s, d).groupBy("degree").agg(F.count("*").alias("vertices")), f"SELECT degree, count(*) AS vertices FROM ({_DEGREES}) GROUP BY degree")
add("count_distinct_targets", lambda s, d: ps(s, d).agg(F.count_distinct("dst").alias("targets"), F.count_distinct("src", "dst").alias("pairs")), f"SELECT count(DISTINCT dst) AS targets, count(DISTINCT (src, dst)) AS pairs FROM ({PS})")
add(
    "bitmap_counts",
    lambda s, d: bits.set_bits(bits.merge(bits.build(frontier(s, d).select(F.lit(0).cast("long").alias("graph_id"), "v")), bits.build(_expand(s, d, True).select(F.lit(0).cast("long").alias("graph_id"), "v")))),
    f"SELECT 0::BIGINT AS graph_id, count(DISTINCT v)::BIGINT AS visited FROM (SELECT v FROM ({FRONT}) UNION SELECT v FROM ({_EXPAND}))",
)


def _owned(s: SparkSession, d: str) -> DataFrame:
    n = _n(s, d)
    return ps(s, d).select(owner_of("src", n, 3).alias("source"), owner_of("dst", n, 3).alias("owner"))


_OWNED = f"SELECT least(src // ns, 2)::INTEGER AS source, least(dst // ns, 2)::INTEGER AS owner FROM ({PS}), (SELECT ceil(count(*) / 3.0)::BIGINT AS ns FROM part)"
add("metrics_rollup", lambda s, d: _owned(s, d).rollup("source", "owner").agg(F.count("*").alias("reads")), f"SELECT source, owner, count(*) AS reads FROM ({_OWNED}) GROUP BY ROLLUP (source, owner)")
add("metrics_cube", lambda s, d: _owned(s, d).cube("source", "owner").agg(F.count("*").alias("reads"), F.grouping_id().alias("grouping")), f"SELECT source, owner, count(*) AS reads, grouping(source, owner) AS grouping FROM ({_OWNED}) GROUP BY CUBE (source, owner)")


def _grouping_sets(s: SparkSession, d: str) -> DataFrame:
    return _owned(s, d).groupingSets([["source"], ["owner"], []], "source", "owner").agg(F.count("*").alias("reads"))


add("metrics_grouping_sets", _grouping_sets, f"SELECT source, owner, count(*) AS reads FROM ({_OWNED}) GROUP BY GROUPING SETS ((source), (owner), ())")
add("local_remote_counts", lambda s, d: _owned(s, d).groupBy("source").agg(F.count_if(F.col("source") == F.col("owner")).alias("local"), F.count_if(F.col("source") != F.col("owner")).alias("remote")), f"SELECT source, count(*) FILTER (source = owner) AS local, count(*) FILTER (source <> owner) AS remote FROM ({_OWNED}) GROUP BY source")
add(
    "adjacency_rows",
    lambda s, d: files.adjacency_rows(ps(s, d), 64).select("src", "chunk_no", F.size("dsts").cast("long").alias("n"), F.element_at("dsts", 1).alias("first"), F.aggregate("dsts", F.lit(0).cast("long"), lambda a, x: a + x).alias("total")),
    f"SELECT src, chunk_no, count(*) AS n, min(dst) AS first, sum(dst)::BIGINT AS total FROM (SELECT src, dst, (row_number() OVER (PARTITION BY src ORDER BY dst) - 1) // 64 AS chunk_no FROM ({PS})) GROUP BY src, chunk_no",
)


def _batches(s: SparkSession, d: str) -> DataFrame:
    """Tuples of a channel, batched and unpacked again, as they arrive."""
    n = _n(s, d)
    tuples = _expand(s, d, True).select(F.lit(0).cast("long").alias("graph_id"), owner_of("u", n, 3).alias("source"), owner_of("v", n, 3).alias("home"), "v", F.col("u").alias("offer"))
    packets = batched(tuples.where("source <> home"), 16)
    return packets.select("source", "home", F.inline("items")).groupBy("source", F.col("home").alias("owner")).agg(F.count("*").alias("tuples"), F.sum("v").alias("total"))


add(
    "channel_batches",
    _batches,
    f"SELECT source, owner, count(*) AS tuples, sum(v)::BIGINT AS total FROM (SELECT v, least(u // ns, 2)::INTEGER AS source, least(v // ns, 2)::INTEGER AS owner FROM ({_EXPAND}), (SELECT ceil(count(*) / 3.0)::BIGINT AS ns FROM part)) WHERE source <> owner GROUP BY source, owner",
)
add(
    "pivot_levels",
    lambda s, d: level_metrics(s, d, "part_supp").groupBy("graph_id").pivot("level", [0, 1, 2]).agg(F.sum("claims")).selectExpr("graph_id", "`0` as l0", "`1` as l1", "`2` as l2"),
    f"SELECT graph_id, (sum(claims) FILTER (level = 0))::BIGINT AS l0, (sum(claims) FILTER (level = 1))::BIGINT AS l1, (sum(claims) FILTER (level = 2))::BIGINT AS l2 FROM ({oracle.level_metrics(PS, '(SELECT max(greatest(src, dst)) + 1 FROM e)')}) GROUP BY graph_id",
)
add(
    "unpivot_degrees",
    lambda s, d: degrees(s, d).agg(F.min("degree").alias("least"), F.max("degree").alias("most")).unpivot([], ["least", "most"], "what", "degree"),
    f"SELECT what, degree FROM (SELECT min(degree) AS least, max(degree) AS most FROM ({_DEGREES})) UNPIVOT (degree FOR what IN (least, most))",
)

# Windows.


def _by_user():
    return Window.partitionBy("user_id").orderBy("ts", "event_id")


add(
    "win_next_event",
    lambda s, d: load(s, d, "events", "event_id", "user_id", "ts").select("event_id", F.lead("event_id").over(_by_user()).alias("next"), F.lag("event_id", 2).over(_by_user()).alias("before"), F.first("event_id").over(_by_user()).alias("first")),
    "SELECT event_id, lead(event_id) OVER w AS next, lag(event_id, 2) OVER w AS before, first_value(event_id) OVER w AS first FROM events WINDOW w AS (PARTITION BY user_id ORDER BY ts, event_id)",
)
add(
    "win_topk_degree",
    lambda s, d: load(s, d, "customer", "c_custkey", "c_nationkey").join(load(s, d, "orders", "o_custkey").groupBy(F.col("o_custkey").alias("c_custkey")).agg(F.count("*").alias("degree")), "c_custkey")
    .withColumn("place", F.row_number().over(Window.partitionBy("c_nationkey").orderBy(F.desc("degree"), "c_custkey"))).where("place <= 3"),
    "SELECT * FROM (SELECT c_custkey, c_nationkey, degree, row_number() OVER (PARTITION BY c_nationkey ORDER BY degree DESC, c_custkey)::INTEGER AS place FROM customer JOIN (SELECT o_custkey, count(*) AS degree FROM orders GROUP BY 1) ON o_custkey = c_custkey) WHERE place <= 3",
)
add(
    "win_cumulative_reach",
    lambda s, d: tree(s, d).groupBy("graph_id", "level").agg(F.count("*").alias("found")).withColumn("reached", F.sum("found").over(Window.partitionBy("graph_id").orderBy("level"))),
    f"SELECT graph_id, level, found, sum(found) OVER (PARTITION BY graph_id ORDER BY level)::BIGINT AS reached FROM (SELECT graph_id, level, count(*) AS found FROM ({TREE}) GROUP BY 1, 2)",
)
add(
    "win_moving_frontier",
    lambda s, d: load(s, d, "events", "event_id", "user_id", "ts").select("event_id", F.count("*").over(Window.partitionBy("user_id").orderBy(F.unix_seconds(F.col("ts").cast("timestamp"))).rangeBetween(-86400, 0)).alias("day_before"), F.sum("event_id").over(_by_user().rowsBetween(-2, 0)).alias("last_three")),
    "SELECT event_id, count(*) OVER (PARTITION BY user_id ORDER BY floor(epoch(ts))::BIGINT RANGE BETWEEN 86400 PRECEDING AND CURRENT ROW) AS day_before, (sum(event_id) OVER (PARTITION BY user_id ORDER BY ts, event_id ROWS BETWEEN 2 PRECEDING AND CURRENT ROW))::BIGINT AS last_three FROM events",
)


def _ranks(s: SparkSession, d: str) -> DataFrame:
    w = Window.partitionBy("c_mktsegment").orderBy("c_nationkey")
    full = Window.partitionBy("c_mktsegment").orderBy("c_nationkey", "c_custkey")
    return load(s, d, "customer", "c_custkey", "c_nationkey", "c_mktsegment").select(
        "c_custkey", F.rank().over(w).alias("rank"), F.dense_rank().over(w).alias("dense"), F.ntile(4).over(full).alias("quarter"),
        F.percent_rank().over(w).alias("percent"), F.cume_dist().over(w).alias("share"), F.nth_value("c_custkey", 2).over(full).alias("second"),
    )


add(
    "win_rank_all",
    _ranks,
    """SELECT c_custkey, (rank() OVER w)::INTEGER AS rank, (dense_rank() OVER w)::INTEGER AS dense, (ntile(4) OVER f)::INTEGER AS quarter, percent_rank() OVER w AS percent, cume_dist() OVER w AS share, nth_value(c_custkey, 2) OVER f AS second
       FROM customer WINDOW w AS (PARTITION BY c_mktsegment ORDER BY c_nationkey), f AS (PARTITION BY c_mktsegment ORDER BY c_nationkey, c_custkey)""",
)

# Order, limits and sets.
add("topk_hubs", lambda s, d: degrees(s, d).orderBy(F.desc("degree"), "src").limit(10), f"SELECT src, degree FROM ({_DEGREES}) ORDER BY degree DESC, src LIMIT 10")
add("sort_tree", lambda s, d: tree(s, d).orderBy("level", F.desc("v")).select("level", "v"), f"SELECT level, v FROM ({TREE}) ORDER BY level, v DESC")
add("limit_offset", lambda s, d: tree(s, d).orderBy("level", "v").select("level", "v").offset(5).limit(7), f"SELECT level, v FROM ({TREE}) ORDER BY level, v LIMIT 7 OFFSET 5")
_A, _B = f"SELECT dst AS v FROM ({PS}) WHERE src = 1", f"SELECT dst AS v FROM ({PS}) WHERE src = 2"


def _targets(s: SparkSession, d: str, v: int) -> DataFrame:
    return ps(s, d).where(F.col("src") == v).select(F.col("dst").alias("v"))


add("set_union_frontiers", lambda s, d: _targets(s, d, 1).union(_targets(s, d, 2)).distinct(), f"{_A} UNION {_B}")
add("set_union_all", lambda s, d: _targets(s, d, 1).withColumn("a", F.lit(1)).unionByName(_targets(s, d, 2), allowMissingColumns=True), f"SELECT v, 1 AS a FROM ({_A}) UNION ALL SELECT v, NULL FROM ({_B})")
add("set_intersect_reach", lambda s, d: _targets(s, d, 1).intersect(_targets(s, d, 2)), f"{_A} INTERSECT {_B}")
add("set_intersect_all", lambda s, d: _targets(s, d, 1).intersectAll(_targets(s, d, 2)), f"{_A} INTERSECT ALL {_B}")
add("set_except_unreached", lambda s, d: s.range(17_000).select(F.col("id").alias("v")).exceptAll(bfs(s, d, "order_part").select("v")), f"SELECT range AS v FROM range(17000) EXCEPT ALL SELECT v FROM ({oracle.tree(OP)})")
add("set_except", lambda s, d: _targets(s, d, 1).subtract(_targets(s, d, 2)), f"{_A} EXCEPT {_B}")

# Subqueries.


def _sql(s: SparkSession, d: str, text: str, *tables: str) -> DataFrame:
    for t in tables:
        load(s, d, t).createOrReplaceTempView(f"own_{t}")
    return s.sql(text)


add("sub_exists", lambda s, d: _sql(s, d, "SELECT c_custkey FROM own_customer WHERE EXISTS (SELECT 1 FROM own_orders WHERE o_custkey = c_custkey AND o_totalprice > 400000)", "customer", "orders"), "SELECT c_custkey FROM customer WHERE EXISTS (SELECT 1 FROM orders WHERE o_custkey = c_custkey AND o_totalprice > 400000)")
add("sub_scalar", lambda s, d: _sql(s, d, "SELECT p_partkey FROM own_part WHERE p_retailprice > (SELECT avg(p_retailprice) FROM own_part)", "part"), "SELECT p_partkey FROM part WHERE p_retailprice > (SELECT avg(p_retailprice) FROM part)")
add("sub_not_in", lambda s, d: _sql(s, d, "SELECT c_custkey FROM own_customer WHERE c_custkey NOT IN (SELECT o_custkey FROM own_orders)", "customer", "orders"), "SELECT c_custkey FROM customer WHERE c_custkey NOT IN (SELECT o_custkey FROM orders)")

# Scalar functions by family.
for name, (run, sql) in fn.FAMILIES.items():
    add(f"fn_{name}", run, sql)

# Batch twins of streaming operators.
for name, (run, sql) in windows.TWINS.items():
    add(f"stream_{name}", run, sql)


def _placed_owner(s: SparkSession, d: str) -> DataFrame:
    """Rows and range of ids by partition: each owner's block in a place of its own."""
    edges = placed(ps(s, d))
    n = size_of(edges)
    from frontier.operators.owner import place

    own = place(edges.withColumn("owner", owner_of("src", n, 4)), 4)
    return own.groupBy(F.spark_partition_id().cast("long").alias("owner")).agg(F.count("*").alias("edges"), F.min("src").alias("low"), F.max("src").alias("high"))


add("placed_owners", _placed_owner, f"SELECT least(src // ns, 3) AS owner, count(*) AS edges, min(src) AS low, max(src) AS high FROM ({PS}), (SELECT ceil((max(greatest(src, dst)) + 1) / 4.0)::BIGINT AS ns FROM ({PS})) GROUP BY 1")
