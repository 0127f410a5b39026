"""Table functions and vectorised functions of the session."""

from __future__ import annotations

import numpy as np
import pandas as pd
from pyspark.sql import SparkSession
from pyspark.sql import functions as F
from pyspark.sql.types import DoubleType, IntegerType, LongType, Row, StructField, StructType

from frontier.operators.methods import kernel


TREE = StructType([StructField("graph_id", LongType()), StructField("v", LongType()), StructField("level", IntegerType()), StructField("parent", LongType())])


@F.udtf(returnType=TREE)
class SearchEachGraph:
    """A search per partition of a table (graph_id, src, dst) from its smallest
    vertex: ``bfs_tvf(TABLE(edges) PARTITION BY graph_id)``."""

    def __init__(self):
        self.rows = []
        self.graph = None

    def eval(self, row: Row):
        self.graph = row["graph_id"]
        self.rows.append((row["src"], row["dst"]))

    def terminate(self):
        if self.rows:
            pairs = np.array(self.rows, np.int64)
            for v, level, parent in zip(*kernel(pairs[:, 0], pairs[:, 1], pairs[:, 0].min()[None])):
                yield self.graph, int(v), int(level), None if parent < 0 else int(parent)


@F.pandas_udf(DoubleType())
def damped(level: pd.Series) -> pd.Series:
    """A weight that halves with each level, for users' own predicates."""
    return 0.5 ** level.astype(float)


def register(spark: SparkSession) -> None:
    spark.udtf.register("bfs_tvf", SearchEachGraph)
    spark.udf.register("damped", damped)


def register_views(spark: SparkSession, sf_dir: str) -> None:
    """edges_<graph> views of all table-made graphs, for SQL users."""
    from frontier.sources.tables import GRAPHS

    for name, (build, _) in GRAPHS.items():
        build(spark, sf_dir).createOrReplaceTempView(f"edges_{name}")
