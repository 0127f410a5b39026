"""The visited set as packed bits: one row of 4096 bytes for 32768 vertices."""

from __future__ import annotations

from functools import reduce

from pyspark.sql import Column, DataFrame
from pyspark.sql import functions as F

BYTES = 4096
BROADCAST_BYTES = 256 << 20


def bucket(v: Column | str) -> Column:
    return F.bitmap_bucket_number(v)


def build(vertices: DataFrame, keys: tuple[str, ...] = ("graph_id",)) -> DataFrame:
    """(keys, bucket, bits) of the vertices' column v."""
    return vertices.groupBy(*keys, bucket("v").alias("bucket")).agg(F.bitmap_construct_agg(F.bitmap_bit_position("v")).alias("bits"))


def merged(rows: DataFrame, keys: tuple[str, ...] = ("graph_id",)) -> DataFrame:
    """One row for each bucket of the given rows."""
    return rows.groupBy(*keys, "bucket").agg(F.bitmap_or_agg("bits").alias("bits"))


def merge(one: DataFrame, other: DataFrame) -> DataFrame:
    return merged(one.unionByName(other))


def bit_at(bits: Column, v: Column) -> Column:
    """1 or 0; bucket number and bit position must be used together, since
    vertices 0 and 1 share the position 0 in different buckets."""
    position = F.bitmap_bit_position(v)
    byte = F.conv(F.hex(F.substring(bits, (position / 8).cast("int") + 1, F.lit(1))), 16, 10).cast("int")
    return byte.bitwiseAND(F.power(F.lit(2), position % 8).cast("int")) != 0


def unvisited(candidates: DataFrame, bitmap: DataFrame, broadcast: bool, keys: tuple[str, ...] = ("graph_id",), place: Column | None = None) -> DataFrame:
    """The candidates (keys, v, ...) whose bit isn't set; ``place`` is the number
    under which the bitmap knows v."""
    place = F.col("v") if place is None else place
    table = bitmap.select(*(F.col(k).alias(f"{k}_") for k in keys), F.col("bucket").alias("bucket_"), F.col("bits").alias("bits_"))
    table = F.broadcast(table) if broadcast else table.hint("shuffle_hash")
    on = [F.col(k) == F.col(f"{k}_") for k in keys] + [bucket(place) == F.col("bucket_"), bit_at(F.col("bits_"), place)]
    return candidates.join(table, reduce(Column.__and__, on), "left_anti")


def set_bits(bitmap: DataFrame) -> DataFrame:
    """(graph_id, visited): how many bits are set."""
    return bitmap.groupBy("graph_id").agg(F.sum(F.bitmap_count("bits")).alias("visited"))


def working_set(n: int, owners: int = 1) -> dict[str, int]:
    """Bytes of packed bits and of a parent array for n vertices, by owner."""
    own = -(-n // owners)
    return {"n": n, "owners": owners, "bitmap_bytes": -(-own // 8), "parent_bytes": 8 * own}
