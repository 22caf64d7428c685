"""Inputs and outputs: tables in common formats, and the derived relations that workloads profile.

A derived relation is one SELECT in the common subset of Spark SQL and DuckDB, with {table} for each base table; so both engines see the same rows.
"""

from __future__ import annotations

import re
from collections.abc import Iterable, Sequence

from pyspark.sql import DataFrame, SparkSession
from pyspark.sql import types as T

BASE = ("region", "nation", "customer", "supplier", "part", "orders", "lineitem", "events", "documents", "embeddings", "pages", "benchmark", "labels", "conversations")
LINE_ORDER = "l_orderkey, l_linenumber, l_partkey, l_suppkey, l_extendedprice"
LINE_COLUMNS = ("l_orderkey", "l_partkey", "l_suppkey", "l_linenumber", "l_quantity", "l_extendedprice", "l_discount", "l_tax", "l_returnflag", "l_linestatus", "l_shipdate")
STAR = """{lineitem} JOIN {orders} ON l_orderkey = o_orderkey JOIN {customer} ON o_custkey = c_custkey JOIN {nation} ON c_nationkey = n_nationkey
  JOIN {supplier} ON l_suppkey = s_suppkey"""

FIXTURES: dict[str, str] = {
    "lineitem_8c": "SELECT l_orderkey, l_suppkey, l_linenumber, l_quantity, l_discount, l_tax, l_returnflag, l_linestatus FROM {lineitem}",
    "customer_geo": """SELECT c_custkey, c_nationkey, c_mktsegment, n_name, n_regionkey, r_name, 'tpch' AS src
        FROM {customer} JOIN {nation} ON c_nationkey = n_nationkey JOIN {region} ON n_regionkey = r_regionkey""",
    "order_calendar": """SELECT o_orderkey, o_orderdate, CAST(year(o_orderdate) AS INT) AS y, CAST(quarter(o_orderdate) AS INT) AS q, CAST(month(o_orderdate) AS INT) AS m,
        o_orderstatus, o_orderpriority FROM {orders}""",
    "events_flat": """SELECT event_id, user_id, event_type, value, props, regexp_extract(props, '"k": *([0-9]+)', 1) AS k, CAST(hour(ts) AS INT) AS hr FROM {events}""",
    "docs_labels": """SELECT d.doc_id, lang, source, n_chars, md5(text) AS text_md5, quality, toxic FROM {documents} d LEFT JOIN {labels} l ON d.doc_id = l.doc_id""",
    "documents_5c": "SELECT doc_id, md5(text) AS text, lang, source, n_chars FROM {documents}",
    "conversations_4c": "SELECT conv_id, turn, role, md5(text) AS text FROM {conversations}",
    "orders_nullable": """SELECT o_orderkey, o_custkey, CASE WHEN o_orderstatus <> 'P' THEN o_orderstatus END AS o_orderstatus, CASE WHEN o_orderpriority <> '5-LOW' THEN o_orderdate END AS o_orderdate,
        CASE WHEN o_orderpriority <> '5-LOW' THEN o_orderpriority END AS o_orderpriority, CASE WHEN o_custkey % 3 <> 0 THEN o_custkey % 7 END AS grp FROM {orders}""",
    "geo_nullable": """SELECT c_custkey, c_nationkey, c_mktsegment, CASE WHEN n_regionkey <> 4 THEN n_name END AS n_name, n_regionkey, r_name
        FROM {customer} JOIN {nation} ON c_nationkey = n_nationkey JOIN {region} ON n_regionkey = r_regionkey""",
    "star_12c": f"""SELECT l_orderkey, l_linenumber, l_suppkey, s_nationkey, l_returnflag, l_linestatus, o_custkey, o_orderdate, c_mktsegment, c_nationkey, n_name, n_regionkey
        FROM {STAR}""",
    "wide_small": f"""SELECT l_orderkey, l_partkey, l_suppkey, l_linenumber, l_quantity, l_discount, l_tax, l_returnflag, l_linestatus, o_custkey, o_orderstatus, o_orderpriority,
        p_brand, p_type, p_size, s_nationkey, c_nationkey, c_mktsegment, n_name, n_regionkey
        FROM {STAR} JOIN {{part}} ON l_partkey = p_partkey ORDER BY {LINE_ORDER} LIMIT 500""",
    "short_lhs": """SELECT p_partkey % 10 AS a, CAST(floor(p_partkey / 10) AS INT) % 10 AS b, CAST(floor(p_partkey / 100) AS INT) AS c, (p_partkey * 7 + p_partkey % 10) % 11 AS d,
        (p_partkey * p_partkey) % 13 AS e, (p_partkey % 10 + CAST(floor(p_partkey / 100) AS INT)) % 5 AS f FROM {part}""",
}


def lineitem_rows(n: int, columns: int | Sequence[str] = len(LINE_COLUMNS)) -> str:
    """The first n rows of lineitem in a total order, and its first columns."""
    names = LINE_COLUMNS[:columns] if isinstance(columns, int) else columns
    return f"SELECT {', '.join(names)} FROM (SELECT * FROM {{lineitem}} ORDER BY {LINE_ORDER} LIMIT {n}) AS fragment"


def orders_rows(n: int) -> str:
    return f"SELECT * FROM ({FIXTURES['orders_nullable']}) AS all_orders ORDER BY o_orderkey LIMIT {n}"


FIXTURES["lineitem_1000r"] = lineitem_rows(1000)
FIXTURES["lineitem_11c"] = f"SELECT {', '.join(LINE_COLUMNS)} FROM {{lineitem}}"


#: More columns than one mask word holds: remainders and products of a key, a constant, and the key again.
WIDE_66 = ("k", "again", "one", *(f"m{i}" for i in range(2, 41)), *(f"q{i}" for i in range(2, 26)))
FIXTURES["wide_66"] = (
    "SELECT p_partkey AS k, p_partkey + 1 AS again, 1 AS one, " + ", ".join(f"p_partkey % {i} AS m{i}" for i in range(2, 41)) + ", " + ", ".join(f"CAST(floor(p_partkey / {i}) AS INT) AS q{i}" for i in range(2, 26)) + " FROM {part}"
)

#: How Spark makes some of these relations: the same rows, but long texts are digested before a join shuffles them.
DIGESTED_FIRST: dict[str, str] = {
    "docs_labels": """SELECT d.doc_id, lang, source, n_chars, text_md5, quality, toxic
        FROM (SELECT doc_id, lang, source, n_chars, md5(text) AS text_md5 FROM {documents}) d LEFT JOIN {labels} l ON d.doc_id = l.doc_id""",
}


def fixture_sql(name: str) -> str:
    """The SELECT of a derived relation, a base table, or a statement given as such."""
    if name in FIXTURES:
        return FIXTURES[name]
    return f"SELECT * FROM {{{name}}}" if name in BASE else name


def duckdb_sql(name: str) -> str:
    return re.sub(r"\{(\w+)\}", r"\1", fixture_sql(name))


def table(spark: SparkSession, sf_dir: str, name: str) -> DataFrame:
    return spark.read.parquet(f"{sf_dir}/{name}.parquet")


def fixture(spark: SparkSession, sf_dir: str, name: str) -> DataFrame:
    sql = DIGESTED_FIRST.get(name) or fixture_sql(name)
    used = dict.fromkeys(re.findall(r"\{(\w+)\}", sql))
    return spark.sql(sql, **{t: table(spark, sf_dir, t) for t in used})


def load(spark: SparkSession, path: str, fmt: str = "parquet", schema: T.StructType | str | None = None, **options: str) -> DataFrame:
    """A relation from parquet, csv, json, orc or text; give a schema for csv and json, or pass inferSchema knowingly."""
    reader = spark.read.format(fmt).options(**options)
    return (reader.schema(schema) if schema is not None else reader).load(path)


def in_memory(spark: SparkSession, rows: Iterable[Sequence], schema: T.StructType | str) -> DataFrame:
    return spark.createDataFrame(list(rows), schema)


def save(df: DataFrame, path: str, fmt: str = "parquet", partition_by: Sequence[str] = (), mode: str = "overwrite") -> None:
    writer = df.write.format(fmt).mode(mode)
    (writer.partitionBy(*partition_by) if partition_by else writer).save(path)


def save_catalog(found: DataFrame, path: str, relation: str) -> None:
    """A dependency list as one partition of a catalog of such lists."""
    from pyspark.sql import functions as F

    save(found.withColumn("relation", F.lit(relation)), path, partition_by=["relation"], mode="append")
