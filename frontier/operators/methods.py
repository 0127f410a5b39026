"""The searches by name, their baselines and the choice between them."""

from __future__ import annotations

from collections.abc import Iterator

import numpy as np
import pyarrow as pa
from pyspark.sql import Column, DataFrame
from pyspark.sql import functions as F

from frontier.operators import bitmap as bits
from frontier.operators.search import BfsResult, Options, facts_of, placed, search, size_of
from frontier.operators.spooled import search_in_task
from frontier.plans.session import ensure_checkpoints, loop_settings, partitions
from frontier.schema import TREE, BadGraph, as_edges


def _filtered(edges: DataFrame, edge_filter: Column | None, vertex_filter: Column | None) -> DataFrame:
    """Only edges, and only targets (as column v), that the predicates allow."""
    own = edges if edge_filter is None else edges.where(edge_filter)
    return own if vertex_filter is None else own.withColumn("v", F.col("dst")).where(vertex_filter).drop("v")


def bfs_plain(edges: DataFrame, root, *, edge_filter: Column | None = None, vertex_filter: Column | None = None, **options) -> BfsResult:
    return search(_filtered(edges, edge_filter, vertex_filter), root, Options(method="plain", **options))


def bfs_bitmap(edges: DataFrame, root, *, edge_filter: Column | None = None, vertex_filter: Column | None = None, **options) -> BfsResult:
    return search(_filtered(edges, edge_filter, vertex_filter), root, Options(method="bitmap", **options))


def bfs_owner(edges: DataFrame, root, *, owners: int, edge_filter: Column | None = None, vertex_filter: Column | None = None, **options) -> BfsResult:
    return search(_filtered(edges, edge_filter, vertex_filter), root, Options(method="owner", owners=owners, **options))


def bfs_multi(edges: DataFrame, roots: list[int], **options) -> BfsResult:
    """All roots at level 0 of one search; the tree names the nearest root."""
    start = edges.sparkSession.createDataFrame([(0, r) for r in roots], "graph_id long, v long")
    return search(edges, start, Options(method=options.pop("method", "plain"), track_root=True, **options))


def bfs_many(edges: DataFrame, roots: DataFrame, *, mode: str = "lockstep", shared_graph: bool = False, **options) -> BfsResult:
    """A search per row (graph_id, v) of ``roots``. ``lockstep`` runs one loop
    for all; ``isolated`` sends each graph to one task and searches there, for
    graphs that are known to be small. ``shared_graph``: graph_id of the roots
    only numbers searches over the same edges."""
    if mode == "lockstep":
        return search(edges, roots, Options(method=options.pop("method", "plain"), shared_graph=shared_graph, **options))
    if shared_graph:
        raise BadGraph("isolated searches need a graph of their own")
    own = as_edges(edges).select("graph_id", "src", "dst").withColumn("is_root", F.lit(False))
    start = roots.select(F.col("graph_id").cast("long").alias("graph_id"), F.col("v").cast("long").alias("src"), F.col("v").cast("long").alias("dst"), F.lit(True).alias("is_root"))

    def one(table: pa.Table) -> pa.Table:
        root = np.array(table.column("is_root"))
        src, dst = (table.column(c).to_numpy() for c in ("src", "dst"))
        if not root.any():
            return pa.table({"graph_id": pa.array([], pa.int64()), "v": pa.array([], pa.int64()), "level": pa.array([], pa.int32()), "parent": pa.array([], pa.int64())})
        v, level, parent = kernel(src[~root], dst[~root], np.unique(src[root]))
        graph = np.full(len(v), table.column("graph_id")[0].as_py(), np.int64)
        return pa.table({"graph_id": graph, "v": v, "level": level.astype(np.int32), "parent": pa.array(parent, pa.int64(), from_pandas=True, mask=parent < 0)})

    ensure_checkpoints(edges.sparkSession)
    tree = own.unionByName(start).groupBy("graph_id").applyInArrow(one, TREE).checkpoint()
    claims = [r["n"] for r in tree.groupBy("level").agg(F.count("*").alias("n")).orderBy("level").collect()]
    return BfsResult(tree, claims, 0.0, "isolated", 0)


def kernel(src: np.ndarray, dst: np.ndarray, roots: np.ndarray) -> tuple[np.ndarray, np.ndarray, np.ndarray]:
    """(v, level, least parent or -1) by sorted adjacency in one process."""
    ids, coded = np.unique(np.concatenate([src, dst, roots]), return_inverse=True)
    s, d, r = coded[: len(src)], coded[len(src) : len(src) + len(dst)], coded[len(src) + len(dst) :]
    order = np.argsort(s, kind="stable")
    s, d = s[order], d[order]
    starts = np.searchsorted(s, np.arange(len(ids) + 1))
    level = np.full(len(ids), -1, np.int32)
    parent = np.full(len(ids), -1, np.int64)
    level[r] = 0
    now, at = np.unique(r), 0
    while len(now):
        counts = starts[now + 1] - starts[now]
        total = int(counts.sum())
        flat = np.arange(total) - np.repeat(np.cumsum(counts) - counts, counts) + np.repeat(starts[now], counts)
        targets, parents = d[flat], np.repeat(now, counts)
        fresh = level[targets] < 0
        targets, parents = targets[fresh], parents[fresh]
        at += 1
        new, first = np.unique(targets, return_index=True)
        level[new] = at
        parent[new] = parents[first]  # the frontier ascends, so the first is the least
        now = new
    reached = np.flatnonzero(level >= 0)
    return ids[reached], level[reached], np.where(parent[reached] >= 0, ids[parent[reached]], -1)


def bfs_sequential(edges: DataFrame, root: int) -> BfsResult:
    """The whole search in one task, over targets spooled to its disk. Tasks of all
    partitions bring the edges of a source together before."""
    spark = edges.sparkSession
    with loop_settings(spark):
        own = as_edges(edges).select("graph_id", "src", "dst")
        together = own.repartition(partitions(spark), "src").sortWithinPartitions("src").checkpoint()
        n, _ = facts_of(together)
        start = spark.createDataFrame([(root,)], "v long")
        tree = search_in_task(together, start).select(F.lit(0).cast("long").alias("graph_id"), "v", "level", "parent").checkpoint()
    claims = [r["n"] for r in tree.groupBy("level").agg(F.count("*").alias("n")).orderBy("level").collect()]
    return BfsResult(tree, claims, 0.0, "sequential", n)


def choose(n: int, m: int, *, bitmap_bytes: int = bits.BROADCAST_BYTES, kernel_edges: int = 0) -> str:
    """Which method ``bfs_auto`` takes: the broadcast bitmap while n/8 bytes stay
    small, else owners with channels. One task's arrays serve graphs of up to
    ``kernel_edges`` edges where the caller asks for that."""
    if kernel_edges and m <= kernel_edges:
        return "sequential"
    return "bitmap" if bits.working_set(n)["bitmap_bytes"] < bitmap_bytes else "owner"


def bfs_auto(edges: DataFrame, root: int, *, owners: int | None = None, **limits) -> BfsResult:
    own = as_edges(edges)
    facts = own.agg(F.count("*").alias("m"), F.max(F.greatest("src", "dst")).alias("top")).first()
    n, method = (facts["top"] or 0) + 1, choose((facts["top"] or 0) + 1, facts["m"], **limits)
    if method == "sequential":
        return bfs_sequential(own, root)
    if method == "bitmap":
        return search(placed(own), root, Options(method="bitmap", bitmap="broadcast"), prepared=True, n=n)
    own_n = owners or int(edges.sparkSession.conf.get("spark.sql.shuffle.partitions"))
    return search(placed(own), root, Options(method="owner", owners=own_n, bitmap="partitioned", check_remote=True), prepared=True, n=n)


def bfs_recursive_sql(edges: DataFrame, root: int, max_level: int) -> DataFrame:
    """(v, level) by SQL recursion. It enumerates walks, so it is for bounded
    depths on small graphs only."""
    name = f"edges_{abs(hash((root, max_level))) % 10**9}"
    as_edges(edges).select("src", "dst").createOrReplaceTempView(name)
    spark = edges.sparkSession
    ensure_checkpoints(spark)
    key = "spark.sql.cteRecursionRowLimit"
    before = spark.conf.get(key, None)
    # The limit is Spark's guard against endless recursion; here the levels end it.
    spark.conf.set(key, "-1")
    try:
        return spark.sql(
            f"""WITH RECURSIVE walk(v, level) MAX RECURSION LEVEL {max_level + 2} AS (
                  SELECT CAST({root} AS BIGINT), 0
                  UNION ALL
                  SELECT e.dst, w.level + 1 FROM walk w JOIN {name} e ON e.src = w.v WHERE w.level < {max_level})
                SELECT v, min(level) AS level FROM walk GROUP BY v"""
        ).checkpoint()
    finally:
        spark.conf.unset(key) if before is None else spark.conf.set(key, before)


def pick_roots(edges: DataFrame, k: int, seed: int = 42) -> DataFrame:
    """k vertices with outgoing edges, in the order of a seeded digest."""
    from_edges = as_edges(edges).select(F.col("src").alias("v")).distinct()
    return from_edges.orderBy(F.md5(F.concat_ws("|", F.lit(seed).cast("string"), F.col("v").cast("string"))), "v").limit(k)


__all__ = ["bfs_auto", "bfs_bitmap", "bfs_many", "bfs_multi", "bfs_owner", "bfs_plain", "bfs_recursive_sql", "bfs_sequential", "choose", "kernel", "pick_roots", "size_of"]
