"""Graphs made of ordinary tables, each as DataFrame code and as SQL.

A graph is (graph_id, src, dst); ids are dense: each kind of vertex starts where
the kind before it ends. ``GRAPHS`` maps a name to (builder, SQL)."""

from __future__ import annotations

from collections.abc import Callable
from functools import reduce

import numpy as np
import pyarrow as pa
from pyspark.sql import Column, DataFrame, SparkSession, Window
from pyspark.sql import functions as F

from frontier.plans.session import ensure_checkpoints, partitions
from frontier.schema import densify

NEIGHBOURS = 8
VECTOR_BLOCK = 20_000
VECTORS_AT_ONCE = 128
COLUMN_GROUP = 64


def load(spark: SparkSession, sf_dir: str, name: str, *columns: str) -> DataFrame:
    """A table with only the named columns, which prunes the scan."""
    df = spark.read.parquet(f"{sf_dir}/{name}.parquet")
    return df.select(*columns) if columns else df


def edges_from(df: DataFrame, src: Column | str, dst: Column | str, *, directed: bool = True, dedup: bool = True) -> DataFrame:
    """(graph_id, src, dst) of any two columns; rows with a null end fall away.
    ``directed=False`` adds every edge's mirror image."""
    c = lambda x: (F.col(x) if isinstance(x, str) else x).cast("long")
    own = df.select(c(src).alias("src"), c(dst).alias("dst")).where("src is not null and dst is not null")
    own = own.distinct() if dedup else own
    own = own if directed else own.union(own.select("dst", "src"))
    return own.select(F.lit(0).cast("long").alias("graph_id"), "src", "dst")


def _top(df: DataFrame, column: str) -> int:
    return (df.agg(F.max(column)).first()[0] if df else None) or 0


def part_supp(spark: SparkSession, d: str) -> DataFrame:
    n = load(spark, d, "part").count()
    return edges_from(load(spark, d, "lineitem", "l_partkey", "l_suppkey"), "l_partkey", F.col("l_suppkey") + n, directed=False)


def order_part(spark: SparkSession, d: str) -> DataFrame:
    n = load(spark, d, "orders").count()
    return edges_from(load(spark, d, "lineitem", "l_orderkey", "l_partkey"), "l_orderkey", F.col("l_partkey") + n, directed=False)


def cust_part(spark: SparkSession, d: str) -> DataFrame:
    n = load(spark, d, "customer").count()
    both = load(spark, d, "lineitem", "l_orderkey", "l_partkey").join(load(spark, d, "orders", "o_orderkey", "o_custkey"), F.col("l_orderkey") == F.col("o_orderkey"))
    return edges_from(both, "o_custkey", F.col("l_partkey") + n, directed=False)


def cust_order(spark: SparkSession, d: str) -> DataFrame:
    n = load(spark, d, "customer").count()
    return edges_from(load(spark, d, "orders", "o_custkey", "o_orderkey"), "o_custkey", F.col("o_orderkey") + n, directed=False)


def geo_tree(spark: SparkSession, d: str) -> DataFrame:
    c = load(spark, d, "customer").count()
    parts = (
        edges_from(load(spark, d, "nation"), "n_regionkey", F.col("n_nationkey") + 5),
        edges_from(load(spark, d, "customer"), F.col("c_nationkey") + 5, F.col("c_custkey") + 30),
        edges_from(load(spark, d, "orders"), F.col("o_custkey") + 30, F.col("o_orderkey") + 30 + c),
    )
    return reduce(DataFrame.union, parts)


def user_next(spark: SparkSession, d: str) -> DataFrame:
    """User of each event to the user of the next one. A window per day, and the
    days' first and last events, one row a day, stitch the days together."""
    events = load(spark, d, "events", "event_id", "ts", "user_id").withColumn("day", F.to_date("ts"))
    w = Window.partitionBy("day").orderBy("ts", "event_id")
    inside = events.select(F.col("user_id").alias("u"), F.lead("user_id").over(w).alias("v")).where("v is not null")
    at = F.struct("ts", "event_id", "user_id")
    days = events.groupBy("day").agg(F.min(at).alias("first"), F.max(at).alias("last"))
    by_day = Window.partitionBy(F.lit(0)).orderBy("day")
    between = days.select(F.col("last.user_id").alias("u"), F.lead("first.user_id").over(by_day).alias("v")).where("v is not null")
    return edges_from(inside.union(between), "u", "v")


def user_k(spark: SparkSession, d: str) -> DataFrame:
    events = load(spark, d, "events", "user_id", "props")
    n = _top(events, "user_id") + 1
    return edges_from(events, "user_id", F.get_json_object("props", "$.k").try_cast("long") + n, directed=False)


def event_chain(spark: SparkSession, d: str) -> DataFrame:
    w = Window.partitionBy("user_id").orderBy("ts", "event_id")
    return edges_from(load(spark, d, "events", "event_id", "ts", "user_id").withColumn("next", F.lead("event_id").over(w)), "event_id", "next")


def conv_chain(spark: SparkSession, d: str) -> DataFrame:
    turns = load(spark, d, "conversations", "conv_id", "turn").distinct()
    later = turns.select("conv_id", (F.col("turn") - 1).alias("turn"))
    v = F.col("conv_id") * 1000 + F.col("turn")
    return turns.join(later, ["conv_id", "turn"]).select(F.col("conv_id").alias("graph_id"), v.alias("src"), (v + 1).alias("dst"))


def url_host(url: Column | str) -> Column:
    return F.regexp_extract(url, "^[a-z]+://([^/?#]+)", 1)


def _ranked(spark: SparkSession, pairs: DataFrame, n: int) -> DataFrame:
    """(key, name) edges in both directions, names numbered from n in their order."""
    ensure_checkpoints(spark)
    ids = densify(pairs, "name").withColumnRenamed("id", "name_id")
    return edges_from(pairs.join(ids, "name"), "key", F.col("name_id") + n, directed=False)


def page_host(spark: SparkSession, d: str) -> DataFrame:
    pages = load(spark, d, "pages", "page_id", "url")
    return _ranked(spark, pages.select(F.col("page_id").alias("key"), url_host("url").alias("name")).distinct(), _top(pages, "page_id") + 1)


def page_href(spark: SparkSession, d: str) -> DataFrame:
    pages = load(spark, d, "pages", "page_id", "html")
    links = pages.select(F.col("page_id").alias("key"), F.explode(F.regexp_extract_all("html", F.lit('href="([^"]*)"'), F.lit(1))).alias("name"))
    return _ranked(spark, links.distinct(), _top(pages, "page_id") + 1)


def doc_line(spark: SparkSession, d: str) -> DataFrame:
    docs = load(spark, d, "documents", "doc_id", "text")
    lines = docs.select(F.col("doc_id").alias("key"), F.explode(F.split("text", "\n")).alias("line")).where(F.char_length("line") > 20)
    return _ranked(spark, lines.select("key", F.md5(F.col("line").cast("binary")).alias("name")).distinct(), _top(docs, "doc_id") + 1)


def _block_facts(ids: np.ndarray, table: np.ndarray) -> tuple[np.ndarray, float, int]:
    """What every product with a block needs: its narrow form, its largest norm,
    and how many rows one id has."""
    with np.errstate(over="ignore"):
        return np.ascontiguousarray(table.astype(np.float32).T), float(np.linalg.norm(table, axis=1).max()), int(np.unique(ids, return_counts=True)[1].max())


def _nearest_in(ids: np.ndarray, table: np.ndarray, own: np.ndarray, asked: np.ndarray, k: int, facts: tuple | None = None) -> tuple[np.ndarray, np.ndarray, np.ndarray]:
    """(row of ``asked``, id, score) of the k best of ``table`` for each vector asked.

    A matrix product finds what can be among the best, within its rounding error;
    only those are scored as SQL does, by sums in index order. The k-th largest of
    the maxima of groups of columns is no more than the k-th best score."""
    narrow, most, copies = facts or _block_facts(ids, table)
    k_and_own, norm = k + copies, np.linalg.norm(asked, axis=1)
    fits = np.isfinite(norm) & (norm < 1e18) & (most < 1e18)
    least = np.full(len(asked), -np.inf)
    with np.errstate(invalid="ignore", over="ignore"):
        rough = asked.astype(np.float32) @ narrow
    groups = len(ids) // COLUMN_GROUP
    if groups >= k_and_own:
        highest = rough[:, : groups * COLUMN_GROUP].reshape(len(asked), COLUMN_GROUP, groups).max(axis=1)
        error = 4 * (table.shape[1] + 2) * np.finfo(np.float32).eps * norm * most + 1e-30
        bound = np.partition(highest, groups - k_and_own, axis=1)[:, groups - k_and_own]
        least = np.where(fits, bound - 2 * error, -np.inf)
    row, place = np.nonzero((rough >= least.astype(np.float32)[:, None]) | ~fits[:, None])
    others = own[row] != ids[place]
    row, place = row[others], place[others]
    score = np.zeros(len(row))
    for j in range(table.shape[1]):
        score += asked[row, j] * table[place, j]
    order = np.lexsort((ids[place], -score, row))
    order = order[score[order] > -np.inf]
    row, place, score = row[order], place[order], score[order]
    kept = np.arange(len(row)) - np.searchsorted(row, row) < k
    return row[kept], ids[place[kept]], score[kept]


def knn8(spark: SparkSession, d: str, k: int = NEIGHBOURS) -> DataFrame:
    """The k vectors of largest inner product per vector, ties to smaller ids.

    Blocks of bounded size are compared with all vectors in turn; each keeps its
    best k, and the best k of those remain."""
    vectors = load(spark, d, "embeddings", "vec_id", "embedding").where("embedding is not null")
    top = _top(vectors, "vec_id")
    # A file of one row group would be one task.
    asked_of = vectors.repartition(max(partitions(spark), spark.sparkContext.defaultParallelism))
    best = []
    for low in range(0, top + 1, VECTOR_BLOCK):
        block = vectors.where((F.col("vec_id") >= low) & (F.col("vec_id") < low + VECTOR_BLOCK)).toArrow()
        if not block.num_rows:
            continue
        ids, table = np.array(block["vec_id"]), np.array(block["embedding"].to_pylist(), float)
        shared = spark.sparkContext.broadcast((ids, table))

        def nearest(batches, shared=shared):
            ids, table = shared.value
            facts = _block_facts(ids, table)
            for batch in batches:
                for low in range(0, batch.num_rows, VECTORS_AT_ONCE):
                    part = batch.slice(low, VECTORS_AT_ONCE)
                    own, asked = np.array(part.column(0)), np.array(part.column(1).to_pylist(), float)
                    row, dst, score = _nearest_in(ids, table, own, asked, k, facts)
                    yield pa.RecordBatch.from_arrays([pa.array(own[row], pa.int64()), pa.array(dst, pa.int64()), pa.array(score)], names=["src", "dst", "score"])

        best.append(asked_of.mapInArrow(nearest, "src long, dst long, score double"))
    if not best:
        return spark.createDataFrame([], "graph_id long, src long, dst long")
    w = Window.partitionBy("src").orderBy(F.desc("score"), "dst")
    kept = reduce(DataFrame.union, best).withColumn("place", F.row_number().over(w)).where(F.col("place") <= k)
    return edges_from(kept, "src", "dst", dedup=False)


def line_uniform(spark: SparkSession, d: str, k: int) -> DataFrame:
    """An edge for every row of lineitem, over so few vertices that the mean degree
    is k: from the order's vertex to that of the part and its supplier, which rows
    pair at random."""
    lines = load(spark, d, "lineitem", "l_orderkey", "l_partkey", "l_suppkey")
    n, suppliers = max(1, lines.count() // k), load(spark, d, "supplier").count()
    return edges_from(lines, F.col("l_orderkey") % n, (F.col("l_partkey") * suppliers + F.col("l_suppkey")) % n, dedup=False)


def line_uniform_sql(k: int) -> str:
    return f"""SELECT 0::BIGINT AS graph_id, l_orderkey % n AS src, (l_partkey * s + l_suppkey) % n AS dst
      FROM lineitem, (SELECT greatest(1, count(*) // {k}) AS n FROM lineitem), (SELECT count(*) AS s FROM supplier) WHERE src IS NOT NULL AND dst IS NOT NULL"""


#: Quadrants by a hexadecimal digit: 9, 3, 3 and 1 of 16 digits; the bits of both ends.
_DIGITS, _SRC_BITS, _DST_BITS = "0123456789abcdef", "0000000000001111", "0000000001110001"


def line_rmat(spark: SparkSession, d: str, symmetric: bool = False) -> DataFrame:
    """An edge for every row of lineitem, over an eighth as many vertices (a power of
    two): each bit of both ends is a choice of quadrant, by a digit of the row's digest."""
    lines = load(spark, d, "lineitem", "l_orderkey", "l_linenumber", "l_partkey", "l_suppkey")
    scale = max(1, (-(-lines.count() // 8) - 1).bit_length())
    text = F.concat(*(x for c in lines.columns for x in (F.col(c).cast("string"), F.lit("|"))))
    drawn = lines.select(F.substring(F.md5(text.cast("binary")), 1, scale).alias("x"))
    number = lambda bits: F.conv(F.translate("x", _DIGITS, bits), 2, 10).cast("long")
    return edges_from(drawn, number(_SRC_BITS), number(_DST_BITS), directed=not symmetric, dedup=False)


def line_rmat_sql(symmetric: bool = False) -> str:
    text = " || ".join(f"{c}::VARCHAR || '|'" for c in ("l_orderkey", "l_linenumber", "l_partkey", "l_suppkey"))
    number = lambda bits: f"('0b' || translate(x, '{_DIGITS}', '{bits}'))::BIGINT"
    pairs = f"""SELECT {number(_SRC_BITS)} AS src, {number(_DST_BITS)} AS dst FROM (SELECT substr(md5({text}), 1, scale) AS x
      FROM lineitem, (SELECT greatest(1, ceil(log2(greatest(1, ceil(count(*) / 8)))))::INTEGER AS scale FROM lineitem)) WHERE x IS NOT NULL"""
    return _both(pairs) if symmetric else _one(pairs)


def _both(pairs: str) -> str:
    return f"SELECT 0::BIGINT AS graph_id, src, dst FROM (WITH q AS ({pairs}) SELECT src, dst FROM q UNION ALL SELECT dst, src FROM q)"


def _one(pairs: str) -> str:
    return f"SELECT 0::BIGINT AS graph_id, src, dst FROM ({pairs})"


def _named(pairs: str, n: str) -> str:
    return _both(f"SELECT key AS src, ({n}) + dense_rank() OVER (ORDER BY name) - 1 AS dst FROM ({pairs})")


GRAPHS: dict[str, tuple[Callable[[SparkSession, str], DataFrame], str]] = {
    "part_supp": (part_supp, _both("SELECT DISTINCT l_partkey AS src, l_suppkey + (SELECT count(*) FROM part) AS dst FROM lineitem")),
    "order_part": (order_part, _both("SELECT DISTINCT l_orderkey AS src, l_partkey + (SELECT count(*) FROM orders) AS dst FROM lineitem")),
    "cust_part": (cust_part, _both("SELECT DISTINCT o_custkey AS src, l_partkey + (SELECT count(*) FROM customer) AS dst FROM lineitem JOIN orders ON l_orderkey = o_orderkey")),
    "cust_order": (cust_order, _both("SELECT DISTINCT o_custkey AS src, o_orderkey + (SELECT count(*) FROM customer) AS dst FROM orders")),
    "geo_tree": (
        geo_tree,
        _one("""SELECT n_regionkey::BIGINT AS src, (n_nationkey + 5)::BIGINT AS dst FROM nation
                UNION ALL SELECT (c_nationkey + 5)::BIGINT, c_custkey + 30 FROM customer
                UNION ALL SELECT o_custkey + 30, o_orderkey + 30 + (SELECT count(*) FROM customer) FROM orders"""),
    ),
    "user_next": (user_next, _one("SELECT DISTINCT src, dst FROM (SELECT user_id AS src, lead(user_id) OVER (ORDER BY ts, event_id) AS dst FROM events) WHERE dst IS NOT NULL")),
    "user_k": (user_k, _both("SELECT DISTINCT user_id AS src, CAST(json_extract_string(props, '$.k') AS BIGINT) + (SELECT max(user_id) + 1 FROM events) AS dst FROM events")),
    "event_chain": (event_chain, _one("SELECT src, dst FROM (SELECT event_id AS src, lead(event_id) OVER (PARTITION BY user_id ORDER BY ts, event_id) AS dst FROM events) WHERE dst IS NOT NULL")),
    "conv_chain": (
        conv_chain,
        "SELECT a.conv_id AS graph_id, a.conv_id * 1000 + a.turn AS src, a.conv_id * 1000 + a.turn + 1 AS dst FROM (SELECT DISTINCT conv_id, turn FROM conversations) a JOIN (SELECT DISTINCT conv_id, turn FROM conversations) b ON a.conv_id = b.conv_id AND b.turn = a.turn + 1",
    ),
    "page_host": (page_host, _named("SELECT DISTINCT page_id AS key, regexp_extract(url, '^[a-z]+://([^/?#]+)', 1) AS name FROM pages", "SELECT max(page_id) + 1 FROM pages")),
    "page_href": (page_href, _named("SELECT DISTINCT page_id AS key, unnest(regexp_extract_all(html, 'href=\"([^\"]*)\"', 1)) AS name FROM pages", "SELECT max(page_id) + 1 FROM pages")),
    "doc_line": (
        doc_line,
        _named("SELECT DISTINCT key, md5(line) AS name FROM (SELECT doc_id AS key, unnest(string_split(text, chr(10))) AS line FROM documents) WHERE length(line) > 20", "SELECT max(doc_id) + 1 FROM documents"),
    ),
    "knn8": (
        knn8,
        _one("""SELECT src, dst FROM (SELECT a.vec_id AS src, b.vec_id AS dst,
                  row_number() OVER (PARTITION BY a.vec_id ORDER BY list_inner_product(a.embedding::DOUBLE[], b.embedding::DOUBLE[]) DESC, b.vec_id) AS place
                FROM embeddings a JOIN embeddings b ON a.vec_id <> b.vec_id) WHERE place <= 8"""),
    ),
}
