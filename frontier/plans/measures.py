"""What a search cost: counts per level, rates, speedups and comparisons.

Counts are queries over (tree join edges), so they hold for every method and any
scale; times come from the loop's own clock, with building the graph left out.
"""

from __future__ import annotations

from pyspark.sql import Column, DataFrame, SparkSession, Window
from pyspark.sql import functions as F

from frontier.operators.bitmap import working_set
from frontier.operators.owner import owner_of
from frontier.operators.search import BfsResult
from frontier.schema import as_edges


def scanned(tree: DataFrame, edges: DataFrame, n: int, owners: int = 4, owner_fn: str = "block") -> DataFrame:
    """One row per adjacency entry that the search scans."""
    e = as_edges(edges).select("graph_id", "src", "dst").distinct()
    t = tree.select("graph_id", F.col("v").alias("src"), "level")
    target = tree.select("graph_id", F.col("v").alias("dst"), F.col("level").alias("target"))
    x = t.join(e, ["graph_id", "src"]).join(target, ["graph_id", "dst"])
    return x.withColumns({"source": owner_of("src", n, owners, owner_fn), "owner": owner_of("dst", n, owners, owner_fn)})


def level_metrics(tree: DataFrame, edges: DataFrame, n: int, owners: int = 4, batch: int = 16, owner_fn: str = "block") -> DataFrame:
    """Reads, survivors of the check, claims, local and remote reads, and channel
    rows and batches, by level. Distinct counts go through an aggregate of
    (level, source owner, target) first, which combines before its shuffle."""
    new, remote = F.col("target") == F.col("level") + 1, F.col("source") != F.col("owner")
    x = scanned(tree, edges, n, owners, owner_fn)
    per = x.groupBy("graph_id", "level", "source", "owner", "dst").agg(F.count("*").alias("k"), F.max(new).alias("new"), F.max(remote).alias("remote"))
    pair = per.groupBy("graph_id", "level", "source", "owner").agg(
        F.sum("k").alias("reads"), F.sum(F.when(F.col("new"), F.col("k")).otherwise(0)).alias("survivors"), F.max("remote").alias("remote"),
        F.count("*").alias("rows"), F.count_if("new").alias("rows_new"),
    )
    claims = per.where("new").groupBy("graph_id", "level", "dst").agg(F.lit(1).alias("one")).groupBy("graph_id", "level").agg(F.count("*").alias("claims"))
    far = lambda c: F.sum(F.when(F.col("remote"), F.col(c)).otherwise(0)).cast("long")
    out = pair.groupBy("graph_id", "level").agg(
        F.sum("reads").alias("reads"), F.sum("survivors").cast("long").alias("survivors"),
        F.sum(F.when(F.col("remote"), 0).otherwise(F.col("reads"))).cast("long").alias("local_reads"), far("reads").alias("remote_reads"),
        far("survivors").alias("remote_checked"), far("rows").alias("channel_rows"), far("rows_new").alias("channel_rows_checked"),
        F.sum(F.when(F.col("remote"), F.ceil(F.col("reads") / batch)).otherwise(0)).cast("long").alias("channel_batches"),
    )
    return out.join(claims, ["graph_id", "level"], "left").withColumn("claims", F.coalesce("claims", F.lit(0)).cast("long"))


def coverage(tree: DataFrame, edges: DataFrame) -> DataFrame:
    """(reached, depth, m, m_a): what of the graph was seen."""
    e = as_edges(edges).select("graph_id", "src", "dst").distinct()
    degrees = e.groupBy("graph_id", F.col("src").alias("v")).agg(F.count("*").alias("degree"))
    reached = tree.join(degrees, ["graph_id", "v"], "left").agg(F.count("*").alias("reached"), F.max("level").alias("depth"), F.coalesce(F.sum("degree"), F.lit(0)).alias("m_a"))
    return reached.crossJoin(F.broadcast(e.agg(F.count("*").alias("m")))).select("reached", "depth", "m", "m_a")


def saving(levels: DataFrame) -> DataFrame:
    """Share of claims that the early check spares, and lost races, by level."""
    spared = F.when(F.col("reads") == 0, F.lit(0.0)).otherwise(1 - F.col("survivors") / F.col("reads"))
    return levels.select("graph_id", "level", spared.alias("saving"), (F.col("survivors") - F.col("claims")).alias("lost_races"))


def run_metrics(result: BfsResult, edges: DataFrame, graph: str) -> dict:
    row = coverage(result.tree, edges).first()
    rate = row["m_a"] / result.seconds if result.seconds else None
    return {"method": result.method, "graph": graph, "n": result.n, "m": row["m"], "m_a": row["m_a"], "coverage": row["m_a"] / max(1, row["m"]), "depth": row["depth"], "seconds": result.seconds, "edges_per_s": rate}


RUNS = "method string, graph string, threads int, n long, m long, m_a long, seconds double"


def speedup(runs: DataFrame) -> DataFrame:
    """Rate, speedup over one thread, and slope between thread counts."""
    own = runs.withColumn("rate", F.col("m_a") / F.col("seconds"))
    w = Window.partitionBy("method", "graph").orderBy("threads")
    base = F.first_value("rate").over(w)
    out = own.withColumn("speedup", F.col("rate") / base)
    slope = (F.col("speedup") - F.lag("speedup").over(w)) / (F.col("threads") - F.lag("threads").over(w))
    return out.withColumn("slope", slope)


def sensitivity(runs: DataFrame, by: str) -> DataFrame:
    """Rate along n, m or degree, relative to the first of the series."""
    own = runs.withColumn("rate", F.col("m_a") / F.col("seconds")).withColumn("degree", F.col("m") / F.col("n"))
    w = Window.partitionBy("method", "graph").orderBy(by)
    return own.withColumn("relative", F.col("rate") / F.first_value("rate").over(w))


def throughput(runs: DataFrame, wall: float) -> DataFrame:
    return runs.agg(F.sum("m_a").alias("m_a"), (F.sum("m_a") / F.lit(wall)).alias("edges_per_s"))


def scalability_label(slope: Column) -> Column:
    """good, moderate or poor, from speedup gained per added thread."""
    return F.when(slope >= 0.5, "good").when(slope >= 0.2, "moderate").otherwise("poor")


# Rates that published systems report, in million edges a second.
PUBLISHED = (
    ("T3-1a", "rmat", 200_000_000, 1_000_000_000, None, 500), ("T3-1b", "clique", 32_000_000, 310_000_000, None, 250),
    ("T3-1c", "clique", 4_000_000, 512_000_000, None, 250), ("T3-2", "uniform", 64_000_000, 512_000_000, None, 210),
    ("T3-3a", "uniform", None, 256_000_000, None, 101), ("T3-3b", "uniform", 5_000_000, 256_000_000, None, 305),
    ("T3-3c", "uniform", 2_500_000, 256_000_000, None, 420), ("T3-3d", "uniform", 1_000_000, 256_000_000, None, 540),
    ("T3-4a", "uniform", None, None, 10, 80), ("T3-4b", "uniform", None, None, 50, 232), ("T3-4c", "uniform", None, None, 100, 492),
    ("T3-4d", "uniform", None, None, 200, 731), ("T3-5a", "grid8", 1_000_000, 16_000_000, None, 220), ("T3-5b", "grid16", 1_000_000, 32_000_000, None, 311),
)


# Rates reported of the methods themselves, or implied by reported ratios
# to published systems (2.4 and 5 times), as (method, class of graph, n, m, degree, edges
# traversed, seconds); and the range of speedups by 64 threads over one.
REPORTED = (
    ("owners_64_threads", "uniform", 64_000_000, 512_000_000, 8, 504_000_000, 1.0),
    ("owners_64_threads", "rmat", 200_000_000, 1_000_000_000, 5, 550_000_000, 1.0),
    ("owners_64_threads_degree_50", "uniform", None, None, 50, 1_160_000_000, 1.0),
)
REPORTED_SPEEDUPS = (("least", 14), ("most", 24))


def reported_runs(spark: SparkSession, sweep: bool = False) -> DataFrame:
    """The reported figures in the shape of measured runs."""
    rows = [[m, "any", t, None, 10**6, 10**6, 1.0 / x] for m, most in REPORTED_SPEEDUPS for t, x in ((1, 1), (64, most))] if sweep else [[m, w, 64, n, e, m_a, sec] for m, w, n, e, _, m_a, sec in REPORTED]
    return spark.createDataFrame(rows, RUNS)


def published_rates(spark: SparkSession) -> DataFrame:
    return spark.createDataFrame([list(r) for r in PUBLISHED], "system string, workload string, n long, m long, degree int, mes int")


def compared(runs: DataFrame, spark: SparkSession) -> DataFrame:
    """Measured rates beside published ones of the same class of graph."""
    own = runs.withColumn("own_mes", F.col("m_a") / F.col("seconds") / 1e6).select("method", F.col("graph").alias("workload"), "own_mes")
    return own.join(F.broadcast(published_rates(spark)), "workload").withColumn("ratio", F.col("own_mes") / F.col("mes"))


def working_sets(spark: SparkSession, sizes: list[int], owners: list[int]) -> DataFrame:
    rows = [working_set(n, p) for n in sizes for p in owners]
    return spark.createDataFrame([[r["n"], r["owners"], r["bitmap_bytes"], r["parent_bytes"]] for r in rows], "n long, owners long, bitmap_bytes long, parent_bytes long")


def probe_reads(spark: SparkSession, table_rows: int, reads: int, seed: int = 42) -> DataFrame:
    """Random reads of a table of so many rows: (rows, reads, sum), to be timed."""
    table = spark.range(table_rows).select("id", (F.xxhash64("id", F.lit(seed)) % 1000).alias("value"))
    asked = spark.range(reads).select(F.pmod(F.xxhash64("id", F.lit(seed + 1)), F.lit(table_rows)).alias("id"))
    return asked.join(table, "id").agg(F.lit(table_rows).alias("rows"), F.count("*").alias("reads"), F.sum("value").alias("sum"))


def probe_counters(df: DataFrame, key: str, slots: int = 1 << 20, partial: bool = True) -> DataFrame:
    """Increments of ``slots`` shared counters. Without ``partial`` every
    increment travels to its counter, as an uncombined atomic would."""
    own = df.select(F.pmod(F.col(key), F.lit(slots)).alias("slot"))
    own = own if partial else own.repartition("slot")
    return own.groupBy("slot").agg(F.count("*").alias("n"))
