"""Seeded graph generators as column expressions, the same in SQL.

Random numbers are digits of an md5 digest, so a graph depends on nothing but
its parameters and any engine makes it anew."""

from __future__ import annotations

from pyspark.sql import Column, DataFrame, SparkSession
from pyspark.sql import functions as F

RMAT = (570, 190, 190, 50)
OFFSETS_8 = [(x, y) for x in (-1, 0, 1) for y in (-1, 0, 1) if (x, y) != (0, 0)]
OFFSETS_16 = OFFSETS_8 + [(x, y) for x in (-2, -1, 1, 2) for y in (-2, -1, 1, 2) if abs(x) + abs(y) == 3]


def digits(*parts: Column | int) -> Column:
    """A number below 16**12 from the md5 of the parts joined by bars."""
    texts = [(p if isinstance(p, Column) else F.lit(p)).cast("string") for p in parts]
    return F.conv(F.substring(F.md5(F.concat_ws("|", *texts).cast("binary")), 1, 12), 16, 10).cast("long")


def _digits_sql(*parts: object) -> str:
    text = " || '|' || ".join(f"({p})::VARCHAR" for p in parts)
    return f"('0x' || substr(md5({text}), 1, 12))::BIGINT"


def _edges(df: DataFrame) -> DataFrame:
    return df.select(F.lit(0).cast("long").alias("graph_id"), F.col("src").cast("long").alias("src"), F.col("dst").cast("long").alias("dst"))


def uniform(spark: SparkSession, n: int, d: int, seed: int = 42) -> DataFrame:
    """n vertices with d randomly chosen neighbours each, repeats allowed."""
    rows = spark.range(n * d).select((F.floor(F.col("id") / d)).alias("src"), (F.col("id") % d).alias("i"))
    return _edges(rows.select("src", (digits(seed, F.col("src"), F.col("i")) % n).alias("dst")))


def uniform_sql(n: int | str, d: int | str, seed: int = 42) -> str:
    return f"SELECT 0::BIGINT AS graph_id, src, {_digits_sql(seed, 'src', 'i')} % ({n}) AS dst FROM (SELECT range // ({d}) AS src, range % ({d}) AS i FROM range(({n}) * ({d})))"


def rmat(spark: SparkSession, scale: int, m: int, seed: int = 42, shares: tuple[int, int, int, int] = RMAT, symmetric: bool = False) -> DataFrame:
    """m edges over 2**scale vertices; each bit of both ends comes from a choice
    of quadrant with these shares (per thousand)."""
    a, b, c, _ = shares
    rows = spark.range(m).select(F.col("id").alias("e")).withColumn("draws", F.transform(F.sequence(F.lit(scale - 1), F.lit(0)), lambda i: digits(seed, F.col("e"), i) % 1000))
    number = lambda bit: F.aggregate("draws", F.lit(0).cast("long"), lambda acc, r: acc * 2 + F.when(bit(r), 1).otherwise(0).cast("long"))
    edges = _edges(rows.select(number(lambda r: r >= a + b).alias("src"), number(lambda r: ((r >= a) & (r < a + b)) | (r >= a + b + c)).alias("dst")))
    return edges.union(edges.select("graph_id", "dst", "src")) if symmetric else edges


def rmat_sql(scale: int | str, m: int | str, seed: int = 42, shares: tuple[int, int, int, int] = RMAT, symmetric: bool = False) -> str:
    a, b, c, _ = shares
    one = f"""SELECT e, sum((r >= {a + b})::BIGINT << i)::BIGINT AS src, sum(((r >= {a} AND r < {a + b}) OR r >= {a + b + c})::BIGINT << i)::BIGINT AS dst
              FROM (SELECT e, i, {_digits_sql(seed, 'e', 'i')} % 1000 AS r FROM (SELECT range AS e FROM range({m})), (SELECT range AS i FROM range(({scale})::BIGINT))) GROUP BY e"""
    mirror = " UNION ALL SELECT 0::BIGINT, dst, src FROM q" if symmetric else ""
    return f"WITH q AS ({one}) SELECT 0::BIGINT AS graph_id, src, dst FROM q{mirror}"


def grid(spark: SparkSession, side: int, k: int = 8) -> DataFrame:
    """A square lattice with 8 neighbours, or with the 8 knight's moves as well."""
    offsets = F.array(*[F.struct(F.lit(x).alias("x"), F.lit(y).alias("y")) for x, y in (OFFSETS_8 if k == 8 else OFFSETS_16)])
    cells = spark.range(side * side).select(F.col("id").alias("src"), F.floor(F.col("id") / side).alias("r"), (F.col("id") % side).alias("c"), F.inline(offsets))
    moved = cells.select("src", (F.col("r") + F.col("x")).alias("r"), (F.col("c") + F.col("y")).alias("c"))
    return _edges(moved.where(f"r between 0 and {side - 1} and c between 0 and {side - 1}").select("src", (F.col("r") * side + F.col("c")).alias("dst")))


def grid_sql(side: int | str, k: int = 8) -> str:
    values = ", ".join(f"({x}, {y})" for x, y in (OFFSETS_8 if k == 8 else OFFSETS_16))
    return f"""SELECT 0::BIGINT AS graph_id, src, (r + x) * s + c + y AS dst FROM (SELECT range AS src, range // s AS r, range % s AS c, s
                 FROM range((({side}) * ({side}))::BIGINT), (SELECT ({side})::BIGINT AS s)), (VALUES {values}) o(x, y)
               WHERE r + x BETWEEN 0 AND s - 1 AND c + y BETWEEN 0 AND s - 1"""


def clique_chain(spark: SparkSession, cliques: int, size: int) -> DataFrame:
    """Cliques of one size, each tied to the next by an edge between their last
    and first members, in both directions."""
    inner = spark.range(cliques * size).select(F.col("id").alias("src"), F.explode(F.sequence(F.lit(0).cast("long"), F.lit(size - 1).cast("long"))).alias("i"))
    inner = inner.select("src", (F.floor(F.col("src") / size) * size + F.col("i")).alias("dst")).where("src <> dst")
    tie = spark.range(max(0, cliques - 1)).select((F.col("id") * size + size - 1).alias("src"), ((F.col("id") + 1) * size).alias("dst"))
    return _edges(inner.union(tie).union(tie.select("dst", "src")))


def clique_chain_sql(cliques: int | str, size: int) -> str:
    return f"""WITH t AS (SELECT range * {size} + {size - 1} AS src, (range + 1) * {size} AS dst FROM range((({cliques}) - 1)::BIGINT))
      SELECT 0::BIGINT AS graph_id, src, dst FROM (SELECT a.range AS src, a.range // {size} * {size} + i.range AS dst FROM range((({cliques}) * {size})::BIGINT) a, range({size}) i
        UNION ALL SELECT src, dst FROM t UNION ALL SELECT dst, src FROM t) WHERE src <> dst"""
