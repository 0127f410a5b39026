"""Owners of vertices, and the channel that carries cut edges between them."""

from __future__ import annotations

from pyspark.sql import Column, DataFrame, Window
from pyspark.sql import functions as F


def block_size(n: int, owners: int) -> int:
    return max(1, -(-n // owners))


def owner_of(v: Column | str, n: int, owners: int, by: str = "block") -> Column:
    """Owner number of a vertex: contiguous blocks, or a hash."""
    v = F.col(v) if isinstance(v, str) else v
    if by == "block":
        return F.least(F.floor(v / block_size(n, owners)), F.lit(owners - 1)).cast("int")
    return F.pmod(F.xxhash64(v), F.lit(owners)).cast("int")


def place(df: DataFrame, owners: int, key: str = "owner") -> DataFrame:
    """One partition per owner number, as it stands."""
    return df.repartitionById(owners, key)


def batched(tuples: DataFrame, batch: int) -> DataFrame:
    """(source, home, batch_no, items): the tuples (source, home, graph_id, v, offer)
    in batches of at most ``batch`` for each pair of owners. Tuples are numbered
    and packed where their source's owner is."""
    between = Window.partitionBy("source", "home").orderBy("graph_id", "v", "offer")
    numbered = tuples.withColumn("batch_no", F.floor((F.row_number().over(between) - 1) / batch))
    return numbered.groupBy("source", "home", "batch_no").agg(F.collect_list(F.struct("graph_id", "v", "offer")).alias("items"))


def unbatched(batches: DataFrame) -> DataFrame:
    return batches.select("home", F.inline("items"))
