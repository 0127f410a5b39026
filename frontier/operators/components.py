"""Connected components of edge tables of any size, without the driver."""

from __future__ import annotations

from collections.abc import Callable

from pyspark.sql import DataFrame
from pyspark.sql import functions as F

from frontier.operators.joins import spread_join


def _state(edges: DataFrame) -> tuple:
    code = F.xxhash64("v", "u").bitwiseAND((1 << 40) - 1)
    return tuple(edges.agg(F.count("*"), F.sum(code.cast("decimal(38,0)"))).first())


def star_components(edges: DataFrame, cut: Callable[[DataFrame], DataFrame], max_rounds: int = 100) -> DataFrame:
    """(v, component) for every vertex of ``edges(src, dst)``, direction ignored;
    a component is named by its smallest vertex.

    Alternates two steps until the edges are stars around the smallest vertices:
    every vertex ties its larger neighbours to its smallest one, then its
    smaller neighbours. Both are a partial minimum and a join whose hot keys, the
    centres of large stars, are split; ``cut`` ends the lineage of a round. Self
    loops and repeated edges don't matter, edges with a null end are left out; an
    empty table gives an empty result.
    """
    pair = lambda x, y: (F.least(x, y).alias("u"), F.greatest(x, y).alias("v"))
    edges = edges.where("src is not null and dst is not null")
    vertices = edges.select(F.col("src").alias("v")).union(edges.select("dst")).distinct()
    now = cut(edges.where("src <> dst").select(*pair("src", "dst")).distinct())
    before = None
    for _ in range(max_rounds):
        state = _state(now)
        if state == before:
            break
        before = state
        both = now.select(F.col("u").alias("x"), F.col("v").alias("y")).union(now.select("v", "u"))
        least = both.groupBy("x").agg(F.min("y").alias("m")).select("x", F.least("x", "m").alias("m"))
        large = cut(spread_join(both.where("y > x"), least, "x", rows=state[0]).select(*pair("m", "y")).where("u < v").distinct())
        small_least = large.groupBy("v").agg(F.min("u").alias("m"))
        small = spread_join(large, small_least, "v").select(*pair("u", "m")).where("u < v")
        now = cut(small.union(small_least.select(*pair("m", "v"))).distinct())
    else:
        raise RuntimeError("components did not settle")
    found = now.groupBy("v").agg(F.min("u").alias("component"))
    return cut(vertices.join(found, "v", "left").select("v", F.coalesce("component", "v").alias("component")))
