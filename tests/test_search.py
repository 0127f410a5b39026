"""Searches: worked example, equal methods, invariants, odd graphs, plans."""

import collections

import numpy as np
import pyarrow as pa
import pytest
from pyspark.sql import functions as F

from frontier.operators import bitmap, derived, methods, spooled
from frontier.operators.components import star_components
from frontier.operators.search import Options, placed, search, size_of
from frontier.plans import measures, oracle, searches
from frontier.plans.session import LOOP, loop_settings, partitions
from frontier.plans.validate import validate_tree
from frontier.schema import BadGraph, check_edges, densify
from frontier.sources import files, generators
from frontier.sources.tables import GRAPHS, _nearest_in

PAIRS = [(0, 1), (0, 4), (1, 2), (1, 5), (4, 5), (5, 6), (2, 6), (3, 7)]
TREE = {(0, 0, None), (1, 1, 0), (4, 1, 0), (2, 2, 1), (5, 2, 1), (6, 3, 2)}
VARIANTS = {
    "plain": {},
    "bitmap": {"method": "bitmap"},
    "bitmap_partitioned": {"method": "bitmap", "bitmap": "partitioned"},
    "unchecked": {"method": "bitmap", "check_first": False},
    "owners_1": {"method": "owner", "owners": 1},
    "owners_2": {"method": "owner", "owners": 2},
    "owners_8_hash": {"method": "owner", "owners": 8, "owner_fn": "hash"},
    "batched": {"method": "owner", "owners": 2, "combine": False, "batch": 2},
    "forced": {"method": "owner", "owners": 1, "force_channels": True},
    "checked_at_sender": {"method": "owner", "owners": 2, "check_remote": True},
}


def two_way(spark, pairs):
    return spark.createDataFrame([*pairs, *((b, a) for a, b in pairs)], "src long, dst long")


def rows(tree):
    return {(r["v"], r["level"], r["parent"]) for r in tree.collect()}


def brute(pairs, root):
    out, level, now = {root: (0, None)}, 0, [root]
    targets = collections.defaultdict(set)
    for a, b in pairs:
        targets[a].add(b)
    while now:
        level += 1
        new = {}
        for u in sorted(now):
            for v in targets[u]:
                if v not in out and v not in new:
                    new[v] = (level, u)
        out |= new
        now = list(new)
    return {(v, n, p) for v, (n, p) in out.items()}


@pytest.fixture(scope="module")
def example(spark):
    return two_way(spark, PAIRS)


@pytest.mark.parametrize("name", VARIANTS)
def test_worked_example(example, name):
    found = search(example, 0, Options(**VARIANTS[name]))
    assert rows(found.tree) == TREE and found.claims == [1, 2, 2, 1]


def test_local_first_prefers_local_parents(example):
    found = methods.bfs_owner(example, 0, owners=2, parent_rule="local_first")
    assert {(5, 2, 4), (6, 3, 5)} <= rows(found.tree)


def test_measures_of_the_worked_example(example):
    edges = placed(example)
    found = search(edges, 0, Options(method="bitmap"), prepared=True)
    got = [(r["level"], r["reads"], r["survivors"], r["claims"], r["remote_reads"], r["remote_checked"]) for r in measures.level_metrics(found.tree, edges, 8, 2).orderBy("level").collect()]
    assert got == [(0, 2, 2, 2, 1, 1), (1, 5, 3, 2, 2, 1), (2, 5, 2, 1, 2, 1), (3, 2, 0, 0, 1, 0)]
    assert [(o["reads"], o["survivors"], o["claims"]) for o in found.observed] == [g[1:4] for g in got]
    row = measures.coverage(found.tree, edges).first()
    assert (row["m_a"], row["m"], row["reached"]) == (14, 16, 6)


def test_counts_keep_their_order(spark, sf):
    edges = placed(GRAPHS["part_supp"][0](spark, sf))
    n = size_of(edges)
    tree = search(edges, 0, Options(method="bitmap"), prepared=True).tree
    total = measures.level_metrics(tree, edges, n).agg(*(F.sum(c).alias(c) for c in ("reads", "survivors", "claims", "remote_reads", "remote_checked", "channel_rows_checked"))).first()
    assert (total["reads"], total["survivors"], total["claims"]) == (3810, 1905, 209)
    assert total["remote_reads"] >= total["remote_checked"] >= total["channel_rows_checked"]
    assert {r["violations"] for r in validate_tree(tree, edges).collect()} == {0}
    broken = tree.withColumn("level", F.when(F.col("v") == 5, F.col("level") + 1).otherwise(F.col("level")).cast("int"))
    assert max(r["violations"] for r in validate_tree(broken, edges).collect()) > 0


@pytest.mark.parametrize("pairs", [[(3, 4)], [(0, 0), (0, 1), (0, 1), (1, 0)], [(0, i) for i in range(1, 500)], [(i, i + 1) for i in range(9)], [(0, 1), (2, 3)]])
def test_odd_graphs(spark, pairs):
    edges = spark.createDataFrame(pairs, "src long, dst long").withColumn("v", F.lit("clash")).withColumn("level", F.lit(1))
    assert rows(search(edges, 0, Options(method="bitmap")).tree) == brute(pairs, 0)
    assert rows(methods.bfs_sequential(edges, 0).tree) == brute(pairs, 0)


def test_empty_and_bad_graphs(spark):
    empty = spark.createDataFrame([], "src long, dst long")
    assert rows(search(empty, 4).tree) == {(4, 0, None)}
    for bad in ([(None, 1)], [(-1, 2)]):
        with pytest.raises(BadGraph):
            check_edges(spark.createDataFrame(bad, "src long, dst long"))
    with pytest.raises(BadGraph):
        search(empty, -1)
    with pytest.raises(BadGraph):
        Options(parent_rule="best")


def test_kernel_matches_brute_force():
    r = np.random.default_rng(1)
    for _ in range(30):
        pairs = r.integers(0, 40, (r.integers(1, 90), 2))
        v, level, parent = methods.kernel(pairs[:, 0], pairs[:, 1], np.array([3]))
        assert {(a, b, None if c < 0 else c) for a, b, c in zip(v.tolist(), level.tolist(), parent.tolist())} == brute(pairs.tolist(), 3)


def test_bits_tell_neighbouring_buckets_apart(spark):
    one = spark.createDataFrame([(0, v) for v in (0, 32768, 65537)], "graph_id long, v long")
    asked = spark.createDataFrame([(0, v) for v in (0, 1, 2, 32767, 32768, 32769, 65536, 65537, 65538)], "graph_id long, v long")
    left = {r["v"] for r in bitmap.unvisited(asked, bitmap.build(one), True).collect()}
    assert left == {1, 2, 32767, 32769, 65536, 65538}
    assert bitmap.working_set(32_000_000)["bitmap_bytes"] == 4_000_000


def test_many_searches(spark):
    edges = spark.createDataFrame([(g, v, v + 1) for g in range(5) for v in range(g + 1)], "graph_id long, src long, dst long")
    roots = spark.createDataFrame([(g, 0) for g in range(5)], "graph_id long, v long")
    want = {(g, v, v, v - 1 if v else None) for g in range(5) for v in range(g + 2)}
    for mode in ("lockstep", "isolated"):
        assert {tuple(r) for r in methods.bfs_many(edges, roots, mode=mode).tree.collect()} == want


def test_choice_of_method():
    assert methods.choose(1000, 5000) == "bitmap" and methods.choose(1000, 5000, kernel_edges=5000) == "sequential"
    assert methods.choose(10**6, 10**9) == "bitmap"
    assert methods.choose(10**11, 10**12) == "owner"


def test_auto_takes_every_way(spark, example):
    for limits in ({}, {"kernel_edges": 100}, {"bitmap_bytes": 0}):
        assert rows(methods.bfs_auto(example, 0, owners=2, **limits).tree) == TREE


def test_derived_operators(spark, example):
    assert [r["v"] for r in derived.shortest_path(example, 0, 6).orderBy("step").collect()] == [0, 1, 2, 6]
    assert derived.distance(example, 0, 7) is None and derived.reachable(example, 3, 7)
    assert {tuple(r) for r in derived.components(example).collect()} == {(v, 3 if v in (3, 7) else 0) for v in range(8)}
    assert {tuple(r) for r in derived.components(example, "bfs").collect()} == {(v, 3 if v in (3, 7) else 0) for v in range(8)}
    weighted = spark.createDataFrame([(0, 1, 5.0), (0, 2, 1.0), (2, 1, 1.0), (1, 3, 1.0)], "src long, dst long, weight double")
    want = {(0, 0.0), (1, 2.0), (2, 1.0), (3, 3.0)}
    assert {tuple(r) for r in derived.uniform_cost(weighted, 0).collect()} == want
    assert {tuple(r) for r in derived.uniform_cost(weighted, 0, priority=lambda v, cost: cost - v).collect()} == want


def test_components_of_a_long_path(spark):
    edges = spark.createDataFrame([((i * 37) % 200, ((i + 1) * 37) % 200) for i in range(199)] + [(500, 501)], "src long, dst long")
    got = {tuple(r) for r in star_components(edges, lambda df: df.checkpoint()).collect()}
    assert got == {(v, 0) for v in range(200)} | {(500, 500), (501, 500)}


def test_settings_come_back(spark):
    before = {k: spark.conf.get(k, None) for k in LOOP}
    with pytest.raises(ZeroDivisionError), loop_settings(spark):
        assert spark.conf.get("spark.sql.adaptive.enabled") == "false"
        1 / 0
    assert {k: spark.conf.get(k, None) for k in LOOP} == before


@pytest.mark.parametrize("name", VARIANTS)
def test_a_level_exchanges_once_and_owners_twice(spark, name):
    own = placed(generators.uniform(spark, 300, 4))
    found = search(own, 0, Options(count_exchanges=True, max_level=3, **VARIANTS[name]), prepared=True)
    most = 2 if VARIANTS[name].get("owners", 1) > 1 else 1
    assert len(found.observed) >= 3 and max(o["exchanges"] for o in found.observed) <= most


def test_batches_are_sent_between_owners(spark):
    """As many packets as the pairs of owners need for batches of k."""
    edges = placed(generators.uniform(spark, 400, 6))
    plain = search(edges, 0, Options(method="owner", owners=4, combine=False), prepared=True).observed
    packed = search(edges, 0, Options(method="owner", owners=4, combine=False, batch=16), prepared=True).observed
    for one, many in zip(plain, packed):
        assert one["tuples"] == one["packets"] == many["tuples"]
        assert many["tuples"] / 16 <= many["packets"] <= many["tuples"] / 16 + 12
    combined = search(edges, 0, Options(method="owner", owners=4), prepared=True).observed
    assert sum(o["packets"] for o in combined) < sum(o["tuples"] for o in combined)


@pytest.mark.parametrize("options", [{}, {"method": "bitmap"}, {"method": "owner", "owners": 3}])
def test_null_and_negative_ids_are_refused(spark, options):
    for bad in ([(1, None)], [(None, 2)], [(2, -5)]):
        with pytest.raises(BadGraph):
            search(spark.createDataFrame([(0, 1), *bad], "src long, dst long"), 0, Options(**options))


def test_hubs_are_split_over_their_targets(spark):
    """A star whose centre has most edges: no task holds more than twice another."""
    star = spark.range(1, 40_001).select(F.lit(0).cast("long").alias("src"), F.col("id").alias("dst")).union(spark.range(1, 500).selectExpr("id AS src", "id + 1 AS dst"))
    own = placed(star, hub_degree=1000)
    held = [r["count"] for r in own.groupBy(F.spark_partition_id()).count().collect()]
    assert max(held) <= 2 * 40_000 / partitions(spark)
    for name in ("plain", "bitmap", "bitmap_partitioned", "unchecked", "owners_2", "forced"):
        found = search(own, 0, Options(**VARIANTS[name]), prepared=True)
        assert found.claims == [1, 40_000] and found.observed[0]["reads"] == 40_000


def test_odd_weights(spark):
    chain = spark.createDataFrame([(i, i + 1, 1.0) for i in range(8)], "src long, dst long, weight double")
    with pytest.raises(BadGraph):
        derived.uniform_cost(chain, 0, max_rounds=3)
    for w in (None, -1.0, float("nan")):
        with pytest.raises(BadGraph):
            derived.uniform_cost(spark.createDataFrame([(0, 1, w)], "src long, dst long, weight double"), 0)
    assert derived.components(chain.limit(0), "bfs").count() == 0


def test_stored_graphs(spark, sf, tmp_path):
    edges = GRAPHS["user_k"][0](spark, sf)
    for form in files.FORMS:
        files.write_edges(edges, f"{tmp_path}/{form}", form)
        assert files.read_edges(spark, f"{tmp_path}/{form}", form).exceptAll(edges).isEmpty()
    files.store_blocks(edges, f"{tmp_path}/blocks", 10)
    some = files.read_blocks(spark, f"{tmp_path}/blocks", spark.range(5, 8).withColumnRenamed("id", "v"), 10)
    assert "src_block" in some._jdf.queryExecution().executedPlan().toString()
    assert some.count() == edges.where("src < 10").count()
    assert files.edge_rows(files.adjacency_rows(edges, 3)).exceptAll(edges.select("src", "dst")).isEmpty()


def test_dense_ids(spark):
    names = spark.createDataFrame([(x,) for x in ["b", "a", "é", "c", "a", None]], "name string")
    assert {tuple(r) for r in densify(names, "name").collect()} == {("a", 0), ("b", 1), ("c", 2), ("é", 3)}


def test_uniform_degrees(spark):
    edges = generators.uniform(spark, 50, 8)
    assert {r["count"] for r in edges.groupBy("src").count().collect()} == {8}
    top = lambda e: e.groupBy("src").count().orderBy(F.desc("count")).limit(5).agg(F.sum("count")).first()[0]
    assert top(generators.rmat(spark, 9, 4096)) > 3 * top(generators.uniform(spark, 512, 8))


def test_grid_distance(spark):
    tree = search(generators.grid(spark, 7), 0).tree.collect()
    assert all(r["level"] == max(divmod(r["v"], 7)) for r in tree) and len(tree) == 49


def test_speedup_and_labels(spark):
    runs = spark.createDataFrame([("m", "g", t, 10, 100, 100, 8.0 / t) for t in (1, 2, 4)], measures.RUNS)
    got = measures.speedup(runs).orderBy("threads").collect()
    assert [r["speedup"] for r in got] == [1, 2, 4] and [r["slope"] for r in got] == [None, 1, 1]
    assert measures.compared(runs.withColumn("graph", F.lit("uniform")), spark).count() > 0
    labels = spark.createDataFrame([(0.9,), (0.3,), (0.0,)], "s double").select(measures.scalability_label(F.col("s")).alias("l"))
    assert [r["l"] for r in labels.collect()] == ["good", "moderate", "poor"]


def test_vectors_nearest_are_found_as_by_sums_in_order():
    """Copies, ties, ids out of order and vectors without a norm among them."""
    r = np.random.default_rng(2)
    for n, copies in ((5, 1), (9, 1), (900, 300), (900, 1)):
        ids, table = r.permutation(n) + 7, np.tile(r.normal(size=(-(-n // copies), 16)), (copies, 1))[:n]
        if (n, copies) == (900, 1):
            table[3], table[5], table[6, 0] = np.nan, 1e30, np.inf
        with np.errstate(invalid="ignore"):
            row, dst, score = _nearest_in(ids, table, ids[:40], table[:40], 8)
            for i in range(min(40, n)):
                want = np.zeros(n)
                for j in range(16):
                    want += table[i, j] * table[:, j]
                best = [k for k in np.lexsort((ids, -want)) if ids[k] != ids[i] and want[k] > -np.inf][:8]
                assert dst[row == i].tolist() == ids[best].tolist() and score[row == i].tolist() == want[best].tolist()


@pytest.mark.parametrize("rule", ["min", "max"])
def test_deep_graphs_are_finished_in_one_task(spark, monkeypatch, rule):
    """Of 700 levels only the first are jobs; the tree, counts and limits stay."""
    pairs = [(i, j) for a in range(0, 1400, 2) for i in (a, a + 1) for j in (a + 2, a + 3) if j < 1400]
    edges = placed(two_way(spark, [*pairs, (10**9, 10**9 + 1)]))
    monkeypatch.setattr("frontier.operators.search.TASK_VERTICES", 2 * 10**9)
    found = search(edges, 0, Options(method="bitmap", parent_rule=rule), prepared=True)
    assert found.claims == [1, 2, 3, *[2] * 697] and len(found.observed) == 700 and found.observed[-1]["claims"] == 0
    want = {v: (level, {"min": 0, "max": 1}[rule]) for level in range(2, 700) for v in (2 * level, 2 * level + 1)}
    tree = {r["v"]: r for r in found.tree.collect()}
    assert len(tree) == 1400 and all(tree[v]["level"] == level and tree[v]["parent"] == 2 * level - 2 + side for v, (level, side) in want.items())
    assert {(o["reads"], o["survivors"], o["claims"]) for o in found.observed[20:600]} == {(8, 4, 2)}
    assert search(edges, 0, Options(method="bitmap", max_level=40), prepared=True).depth == 40
    assert search(edges, 0, Options(method="bitmap", target=100), prepared=True).depth == 50


def test_a_search_in_one_task_has_no_limit_of_edges(spark, monkeypatch):
    """Runs read a few at a time, several to a source, ids with large gaps."""
    monkeypatch.setattr("frontier.operators.spooled.AT_ONCE", 3)
    r = np.random.default_rng(3)
    for gap in (1, 10**7):
        pairs = (r.integers(0, 60, (200, 2)) * gap).tolist()
        src, dst = np.array(pairs).T
        batches = [pa.RecordBatch.from_arrays([pa.array(src[a : a + 50]), pa.array(dst[a : a + 50])], names=["src", "dst"]) for a in range(0, 200, 50)]
        batches.append(pa.RecordBatch.from_arrays([pa.array([pairs[0][0]]), pa.array([spooled.START])], names=["src", "dst"]))
        got = pa.Table.from_batches(list(spooled.Spool(iter(batches)).search(0, None, None, False))).to_pylist()
        assert {(x["v"], x["level"], x["parent"]) for x in got} == brute([tuple(p) for p in pairs], pairs[0][0])
    assert methods.bfs_sequential(generators.uniform(spark, 300_000, 16), 0).claims[0] == 1  # 4.8 million edges


def test_recursion_has_no_limit_of_rows(spark):
    wide = spark.range(1, 1_100_001).select(F.lit(0).cast("long").alias("src"), F.col("id").alias("dst"))
    assert methods.bfs_recursive_sql(wide, 0, 1).count() == 1_100_001


@pytest.mark.parametrize("name", ["uniform_d8", "uniform_d100", "rmat", "rmat_two_way"])
def test_searched_graphs_are_made_of_rows(spark, sf, name):
    """Every row of lineitem is an edge, as in SQL; Spark reads that table."""
    import duckdb

    build, sql = searches.DRAWN[name]
    for table in ("lineitem", "supplier"):
        duckdb.sql(f"CREATE OR REPLACE VIEW {table} AS FROM '{sf}/{table}.parquet'")
    edges = build(spark, sf)
    assert any("lineitem" in file for file in edges.inputFiles())
    got = collections.Counter(tuple(r) for r in edges.collect())
    assert got == collections.Counter(duckdb.sql(sql).fetchall()) and sum(got.values()) == 6000 * (1 + (name == "rmat_two_way"))
    assert searches.SQL[f"bfs_{name}"] == oracle.tree(sql)


def test_runs_by_threads_make_a_graph_once(spark, sf, monkeypatch):
    made = []
    own = generators.uniform
    monkeypatch.setattr(searches.g, "uniform", lambda *a: made.append(own(*a).withColumn("src", F.col("src") + F.lit(0))) or made[-1])
    picked = []
    pick = methods.pick_roots
    monkeypatch.setattr(searches.methods, "pick_roots", lambda *a: picked.append(1) or pick(*a))
    runs = searches._thread_runs(spark, sf, (1, 2)).collect()
    assert len(made) == 1 and len(picked) == 2 and [r["threads"] for r in runs] == [1, 2, 1, 2]
    assert runs[0]["m"] == runs[1]["m"] == made[0].distinct().count() and runs[0]["m_a"] == runs[1]["m_a"] > 0
