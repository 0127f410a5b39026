"""Operators that build on the search."""

from __future__ import annotations

from collections.abc import Callable

from pyspark.sql import Column, DataFrame
from pyspark.sql import functions as F

from frontier.operators.components import star_components
from frontier.operators.methods import bfs_multi
from frontier.operators.search import BfsResult, Options, placed, search
from frontier.plans.session import ensure_checkpoints, loop_settings, partitions
from frontier.schema import BadGraph, as_edges


def path_to(tree: DataFrame, target: int) -> list[int]:
    """Vertices from the root to the target, root first; empty if unreached. One
    lookup of one row per level."""
    path: list[int] = []
    at: int | None = target
    while at is not None:
        row = tree.where(F.col("v") == at).select("parent").first()
        if row is None:
            return []
        path.append(at)
        at = row["parent"]
    return path[::-1]


def shortest_path(edges: DataFrame, source: int, target: int) -> DataFrame:
    """(step, v) of a shortest path; no rows if there is none. The search stops
    once the target is found."""
    found = search(edges, source, Options(method="bitmap", target=target))
    return edges.sparkSession.createDataFrame(list(enumerate(path_to(found.tree, target))), "step int, v long")


def distance(edges: DataFrame, source: int, target: int) -> int | None:
    found = search(edges, source, Options(method="bitmap", target=target))
    row = found.tree.where(F.col("v") == target).first()
    return None if row is None else row["level"]


def reachable(edges: DataFrame, source: int, target: int) -> bool:
    return distance(edges, source, target) is not None


def components(edges: DataFrame, method: str = "minlabel") -> DataFrame:
    """(v, component), direction ignored, named by the smallest vertex.
    ``minlabel`` works on all components at once; ``bfs`` searches from the
    smallest vertex left, one component after another, for few components."""
    own = as_edges(edges)
    ensure_checkpoints(edges.sparkSession)
    if method == "minlabel":
        return star_components(own.select("src", "dst"), lambda df: df.checkpoint())
    both = placed(own.select("graph_id", "src", "dst").union(own.select("graph_id", "dst", "src")))
    left = both.select(F.col("src").alias("v")).distinct().checkpoint()
    parts = []
    while (row := left.agg(F.min("v")).first())[0] is not None:
        tree = search(both, row[0], Options(method="bitmap"), prepared=True).tree
        parts.append(tree.select("v", F.lit(row[0]).cast("long").alias("component")).checkpoint())
        left = left.join(parts[-1], "v", "left_anti").checkpoint()
    out = edges.sparkSession.createDataFrame([], "v long, component long")
    for part in parts:
        out = out.union(part)
    return out


def khop(edges: DataFrame, root: int, k: int) -> DataFrame:
    """(v, level) within k steps."""
    return search(edges, root, Options(method="bitmap", max_level=k)).tree.select("v", "level")


def find_within(edges: DataFrame, root: int, k: int, vertices: DataFrame, predicate: Column) -> DataFrame:
    """Attributes of the vertices within k steps that satisfy the predicate."""
    return khop(edges, root, k).join(vertices.where(predicate), "v")


def level_histogram(tree: DataFrame) -> DataFrame:
    return tree.groupBy("graph_id", "level").agg(F.count("*").alias("vertices"))


def shape(tree: DataFrame) -> DataFrame:
    """(graph_id, eccentricity, width, reached) of each tree."""
    per = level_histogram(tree)
    return per.groupBy("graph_id").agg(F.max("level").alias("eccentricity"), F.max("vertices").alias("width"), F.sum("vertices").alias("reached"))


def paths(tree: DataFrame, depth: int) -> DataFrame:
    """(v, path) from the root to every vertex, one join per level."""
    done = tree.where("level = 0").select("v", F.array("v").alias("path"))
    ends = done
    for level in range(1, depth + 1):
        ends = tree.where(F.col("level") == level).join(ends.select(F.col("v").alias("parent"), "path"), "parent").select("v", F.concat("path", F.array("v")).alias("path"))
        done = done.union(ends)
    return done


def uniform_cost(edges: DataFrame, root: int, weight: str = "weight", *, priority: Callable[[Column, Column], Column] | None = None, max_rounds: int = 10_000) -> DataFrame:
    """(v, cost) of cheapest paths over non-negative weights, by rounds in which
    every improved vertex relaxes its edges. ``priority(v, cost)`` orders work:
    only the improved vertices of at most the median priority relax in a round,
    as best-first, greedy and goal-directed searches ask for; the costs are the
    same. Edges with a null end are left out; null, negative or undefined weights
    raise BadGraph, as does a search that is not done after ``max_rounds``."""
    spark = edges.sparkSession
    own = edges.select(F.col("src").cast("long").alias("src"), F.col("dst").cast("long").alias("dst"), F.col(weight).cast("double").alias("w"))
    with loop_settings(spark):
        parts = partitions(spark)
        own = own.where("src is not null and dst is not null").checkpoint()
        if not own.where("w is null or w < 0 or isnan(w)").isEmpty():
            raise BadGraph("a weight is null, negative or undefined")
        own = own.groupBy("src", "dst").agg(F.min("w").alias("w")).repartition(parts, "src").checkpoint()
        best = spark.createDataFrame([(root, 0.0, True)], "v long, cost double, open boolean").repartition(parts, "v").checkpoint()
        for _ in range(max_rounds):
            todo = best.where("open")
            if priority is not None:
                todo = todo.withColumn("p", priority(F.col("v"), F.col("cost")))
                middle = todo.agg(F.percentile_approx("p", 0.5)).first()[0]
                todo = todo.where(F.col("p") <= middle) if middle is not None else todo
            if todo.isEmpty():
                break
            step = todo.select(F.col("v").alias("src"), "cost").join(own, "src").select(F.col("dst").alias("v"), (F.col("cost") + F.col("w")).alias("offer"))
            offers = step.groupBy("v").agg(F.min("offer").alias("offer"))
            worked = todo.select("v", F.lit(True).alias("worked"))
            merged = best.join(offers, "v", "full").join(worked, "v", "left")
            better = F.col("offer") < F.coalesce("cost", F.lit(float("inf")))
            best = merged.select(
                "v", F.when(better, F.col("offer")).otherwise(F.col("cost")).alias("cost"),
                F.coalesce(better | (F.col("open") & F.col("worked").isNull()), F.lit(False)).alias("open"),
            ).repartition(parts, "v").checkpoint()
        else:
            if not best.where("open").isEmpty():
                raise BadGraph(f"costs still fall after {max_rounds} rounds")
        return best.select("v", "cost")


def nearest_root(edges: DataFrame, roots: list[int]) -> BfsResult:
    return bfs_multi(edges, roots)
