"""Whether a table is a breadth-first tree of a graph, at any scale."""

from __future__ import annotations

from functools import reduce

from pyspark.sql import DataFrame
from pyspark.sql import functions as F

from frontier.schema import as_edges


def validate_tree(tree: DataFrame, edges: DataFrame, roots: DataFrame | int = 0, least_parent: bool = True) -> DataFrame:
    """(rule, violations) for each rule a breadth-first tree must keep."""
    spark = tree.sparkSession
    e = as_edges(edges).select("graph_id", "src", "dst").distinct()
    start = spark.createDataFrame([(0, roots)], "graph_id long, v long") if isinstance(roots, int) else roots.select("graph_id", "v")
    t = tree.select("graph_id", "v", "level", "parent")
    up = t.select("graph_id", F.col("v").alias("parent"), F.col("level").alias("parent_level"))
    with_parent = t.where("parent is not null").join(up, ["graph_id", "parent"], "left")
    out = t.select("graph_id", F.col("v").alias("src"), F.col("level").alias("from_level")).join(e, ["graph_id", "src"])
    seen = out.join(t.select("graph_id", F.col("v").alias("dst"), F.col("level").alias("to_level"), F.col("parent").alias("of")), ["graph_id", "dst"], "left")
    rules = {
        "roots are at level 0 without parent": t.where("level = 0 and parent is null").join(start, ["graph_id", "v"], "full").where("level is null").unionByName(start.join(t.where("level = 0"), ["graph_id", "v"], "left_anti"), allowMissingColumns=True),
        "only roots have no parent": t.where("parent is null and level <> 0 or parent is not null and level = 0"),
        "parents are edges": with_parent.join(e.select("graph_id", F.col("src").alias("parent"), F.col("dst").alias("v")), ["graph_id", "parent", "v"], "left_anti"),
        "parents are one level up": with_parent.where("parent_level is null or level <> parent_level + 1"),
        "edges lead at most one level down": seen.where("to_level > from_level + 1"),
        "the reached set is closed": seen.where("to_level is null"),
        "vertices stand once": t.groupBy("graph_id", "v").count().where("count > 1"),
    }
    if least_parent:
        rules["parents are the least ones"] = seen.where("to_level = from_level + 1 and src < of")
    return reduce(DataFrame.union, (df.agg(F.lit(name).alias("rule"), F.count("*").alias("violations")) for name, df in rules.items()))
