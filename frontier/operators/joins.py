"""Joins whose hot keys are split over many tasks."""

from __future__ import annotations

from pyspark.sql import DataFrame
from pyspark.sql import functions as F

LEAST_SPLIT = 64


def spread_join(many: DataFrame, one: DataFrame, key: str, *, rows: int | None = None, counted: DataFrame | None = None) -> DataFrame:
    """The inner join of ``many`` with ``one``, which has a row per key.

    Keys with more than half a partition's share of ``many`` are hot: there are
    at most two a partition, so their list is small whatever the tables hold.
    Their rows are dealt over as many parts as they fill, and only their rows of
    ``one`` are repeated, once a part. All other keys are joined as they stand.
    Rows with a null key join nothing. ``rows`` is the row count of ``many`` where
    it is known; ``counted`` a frame with the same keys that is cheaper to count.
    """
    spark = many.sparkSession
    partitions = int(spark.conf.get("spark.sql.shuffle.partitions"))
    counted = many if counted is None else counted
    most = max(LEAST_SPLIT, (counted.count() if rows is None else rows) // (2 * partitions))
    busy = counted.where(F.col(key).isNotNull()).groupBy(key).agg(F.count("*").alias("__n")).where(F.col("__n") > most)
    hot = {r[0]: -(-r["__n"] // most) for r in busy.collect()}
    if not hot:
        return many.join(one, key)
    parts = spark.createDataFrame(list(hot.items()), many.select(key).schema.add("__parts", "long"))
    dealt = many.join(F.broadcast(parts), key, "left")
    own = F.xxhash64(*(c for c in many.columns))
    dealt = dealt.withColumn("__part", F.when(F.col("__parts").isNotNull(), F.pmod(own, F.col("__parts"))).otherwise(F.lit(0).cast("long"))).drop("__parts")
    every = F.explode(F.sequence(F.lit(0).cast("long"), F.coalesce("__parts", F.lit(1).cast("long")) - 1))
    repeated = one.join(F.broadcast(parts), key, "left").withColumn("__part", every).drop("__parts")
    return dealt.join(repeated, [key, "__part"]).drop("__part")
