"""Schemas of edges, trees and measures, checks, and dense ids."""

from __future__ import annotations

from pyspark.sql import DataFrame
from pyspark.sql import functions as F

EDGES = "graph_id long, src long, dst long, weight double, etype string"
TREE = "graph_id long, v long, level int, parent long"


class BadGraph(ValueError):
    """Edges, roots or options that a search can't use."""


def as_edges(df: DataFrame) -> DataFrame:
    """(graph_id, src, dst[, weight]) of any table with src and dst; other
    columns of whatever name are left behind. Without graph_id all rows are
    of graph 0."""
    kinds = dict(df.dtypes)
    # A cast that changes nothing would rename the column and lose its partitioning.
    own = lambda c, kind: F.col(c) if kinds[c] == kind else F.col(c).cast(kind).alias(c)
    graph = own("graph_id", "bigint") if "graph_id" in kinds else F.lit(0).cast("long").alias("graph_id")
    columns = [graph, own("src", "bigint"), own("dst", "bigint")]
    return df.select(*columns, *([own("weight", "double")] if "weight" in kinds else []))


def check_edges(df: DataFrame) -> DataFrame:
    """The edges as they are; BadGraph for missing columns, nulls or negative ids."""
    for name in ("src", "dst"):
        if name not in df.columns:
            raise BadGraph(f"edges have no column {name}")
    bad = df.where(F.col("src").isNull() | F.col("dst").isNull() | (F.col("src") < 0) | (F.col("dst") < 0))
    if not bad.isEmpty():
        raise BadGraph("edges have null or negative ids")
    return df


def densify(keys: DataFrame, key: str, partitions: int | None = None) -> DataFrame:
    """(key, id): ids 0.. in key order, by a range partition and its counts.

    Two passes: rows are ranked inside range partitions, and each partition's
    offset is the sum of the counts before it, one row a partition. No window
    runs over all rows."""
    distinct = keys.select(key).where(F.col(key).isNotNull()).distinct()
    n = partitions or int(keys.sparkSession.conf.get("spark.sql.shuffle.partitions"))
    ranged = distinct.repartitionByRange(n, key).sortWithinPartitions(key)
    numbered = ranged.withColumn("part", F.spark_partition_id()).withColumn("at", F.monotonically_increasing_id().bitwiseAND((1 << 33) - 1)).checkpoint()
    counts = {r["part"]: r["n"] for r in numbered.groupBy("part").agg(F.count("*").alias("n")).collect()}
    before, offsets = 0, []
    for part in sorted(counts):
        offsets.append((part, before))
        before += counts[part]
    places = keys.sparkSession.createDataFrame(offsets or [(0, 0)], "part int, before long")
    return numbered.join(F.broadcast(places), "part").select(key, (F.col("at") + F.col("before")).alias("id"))
