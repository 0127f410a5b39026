"""Edge lists and trees as files and tables."""

from __future__ import annotations

from pyspark.sql import DataFrame, SparkSession, Window
from pyspark.sql import functions as F

FORMS = ("csv", "json", "orc", "parquet")
EDGE_DDL = "graph_id long, src long, dst long"


def write_edges(edges: DataFrame, path: str, form: str = "parquet") -> None:
    if form not in FORMS:
        raise ValueError(f"edges are written as one of {FORMS}")
    edges.select("graph_id", "src", "dst").write.format(form).options(**({"header": True} if form == "csv" else {})).save(path)


def read_edges(spark: SparkSession, path: str, form: str = "parquet") -> DataFrame:
    """Edges under an explicit schema; text forms stop at malformed rows."""
    options = {"mode": "FAILFAST"} if form in ("csv", "json") else {}
    return spark.read.format(form).schema(EDGE_DDL).options(**options | ({"header": True} if form == "csv" else {})).load(path)


def store_graph(edges: DataFrame, table: str, buckets: int) -> None:
    """A catalog table bucketed by source: joins on src need no exchange of it."""
    edges.select("graph_id", "src", "dst").write.bucketBy(buckets, "src").sortBy("src", "dst").mode("overwrite").saveAsTable(table)


def store_blocks(edges: DataFrame, path: str, block: int) -> None:
    """Edges partitioned by ranges of sources, so that a level reads only the
    blocks its frontier touches."""
    edges.withColumn("src_block", F.floor(F.col("src") / block)).repartition("src_block").sortWithinPartitions("src").write.partitionBy("src_block").parquet(path)


def blocks_of(frontier: DataFrame, block: int, most: int = 10_000) -> list[int] | None:
    """Block numbers of a frontier's vertices; None beyond ``most`` of them."""
    rows = frontier.select(F.floor(F.col("v") / block).alias("b")).distinct().limit(most + 1).collect()
    return None if len(rows) > most else sorted(r["b"] for r in rows)


def read_blocks(spark: SparkSession, path: str, frontier: DataFrame, block: int) -> DataFrame:
    """The stored edges of the frontier's blocks, pruned at the scan."""
    edges, blocks = spark.read.parquet(path), blocks_of(frontier, block)
    return (edges if blocks is None else edges.where(F.col("src_block").isin(blocks))).drop("src_block")


def write_tree(tree: DataFrame, path: str) -> None:
    tree.repartition("level").write.partitionBy("level").mode("append").parquet(path)


def read_tree(spark: SparkSession, path: str) -> DataFrame:
    return spark.read.parquet(path)


def adjacency_rows(edges: DataFrame, most: int = 1024) -> DataFrame:
    """(src, chunk_no, dsts): at most so many neighbours a row, so hubs split."""
    w = Window.partitionBy("src").orderBy("dst")
    numbered = edges.select("src", "dst", F.floor((F.row_number().over(w) - 1) / most).alias("chunk_no"))
    return numbered.groupBy("src", "chunk_no").agg(F.sort_array(F.collect_list("dst")).alias("dsts"))


def edge_rows(adjacency: DataFrame) -> DataFrame:
    return adjacency.select("src", F.explode("dsts").alias("dst"))
