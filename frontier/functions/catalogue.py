"""Scalar functions by family, each as a query and as SQL; SQL functions too."""

from __future__ import annotations

from collections.abc import Callable

from pyspark.sql import DataFrame, SparkSession
from pyspark.sql import functions as F


def _load(s: SparkSession, d: str, t: str) -> DataFrame:
    return s.read.parquet(f"{d}/{t}.parquet")


def register(spark: SparkSession) -> None:
    """owner_of(v, block) and bit_position(v) as functions of the SQL session."""
    spark.sql("CREATE OR REPLACE TEMPORARY FUNCTION owner_of(v BIGINT, block BIGINT) RETURNS BIGINT RETURN v DIV block")
    spark.sql("CREATE OR REPLACE TEMPORARY FUNCTION bit_place(v BIGINT) RETURNS STRUCT<bucket: BIGINT, position: BIGINT> RETURN named_struct('bucket', bitmap_bucket_number(v), 'position', bitmap_bit_position(v))")


def _owners_sql(s: SparkSession, d: str) -> DataFrame:
    register(s)
    _load(s, d, "part").createOrReplaceTempView("fn_part")
    return s.sql("SELECT owner_of(p_partkey, 300) AS owner, count(*) AS parts, max(bit_place(p_partkey).bucket) AS bucket FROM fn_part GROUP BY 1")


FAMILIES: dict[str, tuple[Callable[[SparkSession, str], DataFrame], str]] = {
    "string": (
        lambda s, d: _load(s, d, "pages").select(
            "page_id", F.split("url", "/")[2].alias("host"), F.regexp_extract("url", "([0-9]+)", 1).alias("number"), F.concat_ws("-", F.lower(F.substring("url", 1, 5)), F.trim(F.lit(" x "))).alias("joined"),
            F.char_length("url").alias("length"), F.levenshtein(F.substring("url", 9, 6), F.lit("ththre")).alias("edits"), F.sha2(F.col("url").cast("binary"), 256).alias("sha"), F.upper("url").alias("upper"),
        ),
        """SELECT page_id, string_split(url, '/')[3] AS host, regexp_extract(url, '([0-9]+)', 1) AS number, concat_ws('-', lower(substr(url, 1, 5)), trim(' x ')) AS joined,
           length(url)::INTEGER AS length, levenshtein(substr(url, 9, 6), 'ththre')::INTEGER AS edits, sha256(url) AS sha, upper(url) AS upper FROM pages""",
    ),
    "date": (
        lambda s, d: _load(s, d, "orders").select(
            "o_orderkey", F.date_trunc("month", "o_orderdate").cast("date").alias("month"), F.datediff(F.lit("2000-01-01").cast("date"), "o_orderdate").alias("days"), F.year("o_orderdate").alias("year"),
            F.quarter("o_orderdate").alias("quarter"), F.add_months(F.col("o_orderdate").cast("date"), 2).alias("later"), F.dayofyear("o_orderdate").alias("day"),
        ),
        """SELECT o_orderkey, date_trunc('month', o_orderdate)::DATE AS month, (DATE '2000-01-01' - o_orderdate::DATE)::INTEGER AS days, year(o_orderdate)::INTEGER AS year, quarter(o_orderdate)::INTEGER AS quarter,
           (o_orderdate::DATE + INTERVAL 2 MONTH)::DATE AS later, dayofyear(o_orderdate)::INTEGER AS day FROM orders""",
    ),
    "math": (
        lambda s, d: _load(s, d, "part").select(
            "p_partkey", F.floor(F.col("p_partkey") / 7).alias("div"), F.pmod("p_partkey", F.lit(7)).alias("mod"), F.ceil(F.log2(F.col("p_partkey") + 1.5)).alias("scale"),
            F.round("p_retailprice", 1).alias("price"), F.shiftleft("p_partkey", 3).alias("shifted"), F.conv(F.hex("p_partkey"), 16, 10).cast("long").alias("back"), F.power(F.col("p_size"), 2).alias("square"),
        ),
        """SELECT p_partkey, p_partkey // 7 AS div, p_partkey % 7 AS mod, ceil(log2(p_partkey + 1.5))::BIGINT AS scale, round(p_retailprice, 1) AS price, p_partkey << 3 AS shifted, p_partkey AS back, power(p_size, 2) AS square FROM part""",
    ),
    "array": (
        lambda s, d: _load(s, d, "embeddings").select(
            "vec_id", F.element_at("embedding", 1).cast("double").alias("first"), F.size(F.filter("embedding", lambda x: x > 0)).alias("positive"), F.size(F.slice("embedding", 3, 5)).alias("part"),
            F.array_contains(F.sequence(F.lit(0), F.lit(4)), F.col("label")).alias("known"), F.size(F.array_distinct(F.transform("embedding", lambda x: F.floor(x)))).alias("steps"),
            F.array_max("embedding").cast("double").alias("most"),
        ),
        """SELECT vec_id, embedding[1]::DOUBLE AS first, len(list_filter(embedding, lambda x: x > 0))::INTEGER AS positive, len(embedding[3:7])::INTEGER AS part, list_contains(range(5), label) AS known,
           len(list_distinct(list_transform(embedding, lambda x: floor(x))))::INTEGER AS steps, list_max(embedding)::DOUBLE AS most FROM embeddings""",
    ),
    "map": (
        lambda s, d: _load(s, d, "nation").groupBy("n_regionkey").agg(F.map_from_entries(F.sort_array(F.collect_list(F.struct("n_nationkey", "n_name")))).alias("m")).select(
            "n_regionkey", F.size(F.map_keys("m")).alias("n"), F.array_min(F.map_keys("m")).alias("least"), F.element_at("m", F.array_min(F.map_keys("m"))).alias("name"), F.size(F.map_filter("m", lambda k, v: k > 10)).alias("late"),
        ),
        "SELECT n_regionkey, count(*)::INTEGER AS n, min(n_nationkey) AS least, arg_min(n_name, n_nationkey) AS name, (count(*) FILTER (n_nationkey > 10))::INTEGER AS late FROM nation GROUP BY n_regionkey",
    ),
    "json": (
        lambda s, d: _load(s, d, "events").select("event_id", F.get_json_object("props", "$.k").try_cast("long").alias("k"), F.from_json("props", "k int")["k"].alias("parsed"), F.to_json(F.struct(F.col("user_id").alias("u"))).alias("made")),
        "SELECT event_id, CAST(json_extract_string(props, '$.k') AS BIGINT) AS k, CAST(json_extract_string(props, '$.k') AS INTEGER) AS parsed, '{\"u\":' || user_id || '}' AS made FROM events",
    ),
    "null": (
        lambda s, d: _load(s, d, "lineitem").select("l_orderkey", "l_linenumber", F.coalesce(F.nullif("l_returnflag", F.lit("N")), F.lit("-")).alias("flag"), F.when(F.col("l_discount") > 0.05, 1).when(F.col("l_tax") > 0.05, 2).alias("kind")).distinct(),
        "SELECT DISTINCT l_orderkey, l_linenumber, coalesce(nullif(l_returnflag, 'N'), '-') AS flag, CASE WHEN l_discount > 0.05 THEN 1 WHEN l_tax > 0.05 THEN 2 END AS kind FROM lineitem",
    ),
    "bit": (
        lambda s, d: _load(s, d, "part").select("p_partkey", F.bit_count("p_partkey").alias("ones"), F.bit_get("p_partkey", F.lit(3)).cast("int").alias("third"), F.col("p_partkey").bitwiseXOR(F.lit(85).cast("long")).alias("xor"), F.col("p_partkey").bitwiseAND(12).alias("both")),
        "SELECT p_partkey, bit_count(p_partkey)::INTEGER AS ones, ((p_partkey >> 3) & 1)::INTEGER AS third, xor(p_partkey, 85) AS xor, p_partkey & 12 AS both FROM part",
    ),
    "struct": (
        lambda s, d: _load(s, d, "region").select(F.inline(F.array(F.struct(F.col("r_regionkey").alias("key"), F.col("r_name").alias("name")), F.named_struct(F.lit("key"), F.col("r_regionkey") + 100, F.lit("name"), F.lower("r_name"))))),
        "SELECT r_regionkey AS key, r_name AS name FROM region UNION ALL SELECT r_regionkey + 100, lower(r_name) FROM region",
    ),
    "cast": (
        lambda s, d: _load(s, d, "orders").select("o_orderkey", F.col("o_totalprice").cast("decimal(18,2)").cast("string").alias("price"), F.col("o_orderpriority").try_cast("int").alias("bad"), F.try_divide(F.col("o_orderkey"), F.col("o_orderkey") - F.col("o_orderkey")).alias("by_zero"), F.col("o_orderdate").cast("date").cast("string").alias("day")),
        "SELECT o_orderkey, o_totalprice::DECIMAL(18,2)::VARCHAR AS price, TRY_CAST(o_orderpriority AS INTEGER) AS bad, NULL::DOUBLE AS by_zero, o_orderdate::DATE::VARCHAR AS day FROM orders",
    ),
    "sql_functions": (_owners_sql, "SELECT p_partkey // 300 AS owner, count(*) AS parts, max(CASE WHEN p_partkey = 0 THEN 0 ELSE 1 + (p_partkey - 1) // 32768 END) AS bucket FROM part GROUP BY 1"),
}
