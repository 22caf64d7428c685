"""Operations around dependency discovery: building the relation to profile, and using the results. Each is one small query with its SQL."""

from __future__ import annotations

from collections.abc import Callable, Sequence

import pandas as pd
from pyspark.sql import Column, DataFrame, SparkSession, Window
from pyspark.sql import functions as F

from fdscope.discover.api import local_fds
from fdscope.functions.attrset import names_column
from fdscope.sources.tables import table

Query = Callable[[SparkSession, str], DataFrame]


def as_of(left: DataFrame, right: DataFrame, key: str, left_time: str, right_time: str, value: str) -> DataFrame:
    """Each left row with the last right value of its key at or before its time: a union ordered by time, and the last value seen."""
    a = left.select("*", F.col(left_time).alias("_t"), F.lit(1).alias("_side"), F.lit(None).cast(dict(right.dtypes)[value]).alias("_v"))
    b = right.select(F.col(key), F.col(right_time).alias("_t"), F.lit(0).alias("_side"), F.col(value).alias("_v"))
    w = Window.partitionBy(key).orderBy("_t", "_side").rowsBetween(Window.unboundedPreceding, 0)
    seen = a.unionByName(b, allowMissingColumns=True).withColumn(f"last_{value}", F.last("_v", ignorenulls=True).over(w))
    return seen.where("_side = 1").drop("_t", "_side", "_v")


def within(left: DataFrame, right: DataFrame, left_value: str, right_value: str, width: float) -> DataFrame:
    """Pairs whose values are at most `width` apart: an equi-join on bins of that width and their neighbours."""
    a = left.withColumn("_bin", F.floor(F.col(left_value) / width))
    b = right.withColumn("_bin", F.explode(F.array(*(F.floor(F.col(right_value) / width) + d for d in (-1, 0, 1)))))
    return a.join(b, "_bin").where(F.abs(F.col(left_value) - F.col(right_value)) <= width).drop("_bin")


def group_by_determined(df: DataFrame, keys: Sequence[str], determined: Sequence[str], *aggregates: Column) -> DataFrame:
    """Groups by `keys` alone, when these determine the other grouping columns, and carries those along."""
    return df.groupBy(*keys).agg(*(F.first(c).alias(c) for c in determined), *aggregates)


def majority(df: DataFrame, keys: Sequence[str], column: str) -> DataFrame:
    """keys, column (its most frequent value, the least of ties), n_values: what an almost-dependency should say."""
    counted = df.groupBy(*keys, column).agg(F.count(F.lit(1)).alias("cnt"))
    top = counted.withColumn("_r", F.row_number().over(Window.partitionBy(*keys).orderBy(F.desc("cnt"), column)))
    return top.groupBy(*keys).agg(F.max(F.when(F.col("_r") == 1, F.col(column))).alias(column), F.count(F.lit(1)).alias("n_values"))


def cover_difference(left: DataFrame, right: DataFrame) -> DataFrame:
    """lhs, rhs, side: dependencies of one list that the other lacks."""
    cols = ["lhs", "rhs"]
    return left.select(*cols).exceptAll(right.select(*cols)).withColumn("side", F.lit("left")).unionByName(right.select(*cols).exceptAll(left.select(*cols)).withColumn("side", F.lit("right")))


def mask_names(names: Sequence[str]) -> Callable[[Column], Column]:
    """A vectorised function from masks to column names, for display."""

    @F.pandas_udf("string")
    def show(masks: pd.Series) -> pd.Series:
        return masks.map(lambda m: ",".join(n for i, n in enumerate(names) if m >> i & 1))

    return show


def register(spark: SparkSession) -> None:
    """SQL surface: fd_discover(TABLE(..)) for one small table, read by a single task."""
    from pyspark.sql.functions import udtf

    @udtf(returnType="lhs string, rhs string, lhs_size bigint")
    class Discover:
        def __init__(self):
            self.rows: list = []
            self.names: list[str] = []

        def eval(self, row):
            self.names = self.names or list(row.__fields__)
            self.rows.append(tuple(row))

        def terminate(self):
            if self.rows:
                yield from local_fds(list(zip(*self.rows, strict=True)), len(self.names), self.names)

    spark.udtf.register("fd_discover", Discover)


def _t(spark: SparkSession, sf_dir: str, name: str) -> DataFrame:
    return table(spark, sf_dir, name)


def _scan(spark: SparkSession, sf_dir: str) -> DataFrame:
    return _t(spark, sf_dir, "lineitem").where("l_quantity < 10 AND l_returnflag = 'R'").select("l_orderkey", "l_linenumber", "l_quantity")


def _as_of(spark: SparkSession, sf_dir: str) -> DataFrame:
    e = _t(spark, sf_dir, "events")
    clicks, buys = e.where("event_type = 'click'").select("event_id", "user_id", "ts"), e.where("event_type = 'purchase'").select("user_id", F.col("ts").alias("t"), "value")
    return as_of(clicks, buys, "user_id", "ts", "t", "value").select("event_id", "last_value")


def _udtf(spark: SparkSession, sf_dir: str) -> DataFrame:
    register(spark)
    return spark.sql("SELECT * FROM fd_discover(TABLE(SELECT * FROM {nation}) WITH SINGLE PARTITION)", nation=_t(spark, sf_dir, "nation"))


def _window(spark: SparkSession, sf_dir: str) -> DataFrame:
    w = Window.partitionBy("o_custkey").orderBy("o_orderdate", "o_orderkey")
    o = _t(spark, sf_dir, "orders")
    return o.select("o_orderkey", F.row_number().over(w).cast("long").alias("rn"), F.lag("o_orderkey").over(w).alias("before"), F.count(F.lit(1)).over(Window.partitionBy("o_custkey")).alias("class_size"))


def fd_holds_by(df: DataFrame, group: str, lhs: str, rhs: str) -> DataFrame:
    """group, valid: does lhs determine rhs within each group? A grouped aggregate on Arrow batches, of one row per group and left side."""

    @F.pandas_udf("boolean")
    def all_true(flags: pd.Series) -> bool:
        return bool(flags.all())

    per = df.groupBy(group, lhs).agg((F.min(rhs).eqNullSafe(F.max(rhs))).alias("same"))
    return per.groupBy(group).agg(all_true("same").alias("valid"))


def _set_operations(spark: SparkSession, sf_dir: str) -> DataFrame:
    a, b = _t(spark, sf_dir, "customer").select(F.col("c_nationkey").alias("k")), _t(spark, sf_dir, "supplier").select(F.col("s_nationkey").alias("k"))
    return a.intersect(b).withColumn("how", F.lit("both")).unionByName(a.exceptAll(b).withColumn("how", F.lit("more"))).unionByName(a.union(b).distinct().withColumn("how", F.lit("any")))


def _ranks(spark: SparkSession, sf_dir: str) -> DataFrame:
    w = Window.partitionBy("p_brand").orderBy("p_size")
    rows = _t(spark, sf_dir, "part").select("p_partkey", F.rank().over(w).cast("long").alias("rank"), F.dense_rank().over(w).cast("long").alias("dense"), F.round(F.percent_rank().over(w), 9).alias("pct"))
    return rows.join(_t(spark, sf_dir, "part").select("p_partkey", F.ntile(4).over(Window.partitionBy("p_brand").orderBy("p_size", "p_partkey")).cast("long").alias("quarter")), "p_partkey")


QUERIES: dict[str, Query] = {
    "op_project": lambda s, d: _t(s, d, "orders").select(F.col("o_orderkey").alias("key"), F.year("o_orderdate").cast("long").alias("y"), (F.col("o_totalprice") * 2).alias("twice")),
    "op_filter": lambda s, d: _t(s, d, "part").where("p_size BETWEEN 5 AND 20 AND p_brand IN ('Brand#11', 'Brand#12', 'Brand#13') AND p_name LIKE '%a%' AND NOT (p_type <=> NULL)").select("p_partkey"),
    "op_join_full": lambda s, d: _t(s, d, "customer").select("c_nationkey").distinct().join(_t(s, d, "supplier").select("s_nationkey").distinct(), F.col("c_nationkey") == F.col("s_nationkey"), "full"),
    "op_join_nullsafe": lambda s, d: (q := _t(s, d, "documents").join(_t(s, d, "labels"), "doc_id", "left").groupBy("quality").agg(F.count(F.lit(1)).alias("n"))).join(
        _t(s, d, "labels").select(F.col("quality").alias("q")).distinct().unionByName(s.createDataFrame([(None,)], "q int").select(F.col("q").cast(dict(_t(s, d, "labels").dtypes)["quality"]))), q.quality.eqNullSafe(F.col("q"))
    ).select(F.coalesce(F.col("q").cast("long"), F.lit(-1)).alias("q"), "n"),
    "op_array": lambda s, d: _t(s, d, "embeddings").select(F.col("vec_id").alias("id"), F.size("embedding").cast("long").alias("dim"), F.size(F.filter("embedding", lambda x: x > 0)).cast("long").alias("above")),
    "op_map": lambda s, d: _t(s, d, "nation").groupBy("n_regionkey").agg(F.map_from_entries(F.array_sort(F.collect_list(F.struct("n_nationkey", "n_name")))).alias("m")).select("n_regionkey", F.size("m").cast("long").alias("n"), F.array_join(F.map_values("m"), ",").alias("names")),
    "op_hash_sample": lambda s, d: _t(s, d, "lineitem").where(F.substring(F.md5(F.col("l_orderkey").cast("string").cast("binary")), 1, 1) == "0").groupBy("l_orderkey").agg(F.count(F.lit(1)).alias("class_size")),
    "op_grouping_sets": lambda s, d: s.sql("SELECT p_brand, p_type, count(*) AS n FROM {part} GROUP BY GROUPING SETS ((p_brand), (p_type), (p_brand, p_type))", part=_t(s, d, "part")),
    "op_pivot": lambda s, d: _t(s, d, "orders").groupBy("o_custkey").pivot("o_orderstatus", ["F", "O", "P"]).agg(F.count(F.lit(1))).select("o_custkey", *(F.coalesce(F.col(c), F.lit(0)).alias(f"n_{c.lower()}") for c in "FOP")),
    "op_set_operations": _set_operations,
    "op_rank": _ranks,
    "udaf_fd_holds": lambda s, d: fd_holds_by(_t(s, d, "orders"), "o_orderpriority", "o_custkey", "o_orderstatus"),
    "op_scan": _scan,
    "op_join": lambda s, d: _t(s, d, "orders").join(_t(s, d, "customer"), F.col("o_custkey") == F.col("c_custkey"), "left").groupBy("c_mktsegment").agg(F.count(F.lit(1)).alias("n"), F.round(F.sum("o_totalprice"), 2).alias("total")),
    "op_semi": lambda s, d: _t(s, d, "customer").join(_t(s, d, "orders"), F.col("o_custkey") == F.col("c_custkey"), "left_semi").select("c_custkey"),
    "op_anti": lambda s, d: _t(s, d, "customer").join(_t(s, d, "orders"), F.col("o_custkey") == F.col("c_custkey"), "left_anti").select("c_custkey"),
    "op_asof": _as_of,
    "op_range_join": lambda s, d: within(_t(s, d, "part").select("p_partkey", "p_retailprice"), _t(s, d, "supplier").select("s_suppkey", "s_acctbal"), "p_retailprice", "s_acctbal", 20.0).select("p_partkey", "s_suppkey"),
    "op_agg": lambda s, d: _t(s, d, "lineitem").groupBy("l_suppkey").agg(F.count(F.lit(1)).alias("n"), F.min("l_quantity").alias("lo"), F.max("l_quantity").alias("hi"), F.count_distinct("l_partkey").alias("parts"), F.bit_or("l_linenumber").cast("long").alias("lines")),
    "op_rollup": lambda s, d: _t(s, d, "lineitem").rollup("l_returnflag", "l_linestatus").agg(F.count(F.lit(1)).alias("n"), F.grouping_id().cast("long").alias("absent")),
    "op_cube": lambda s, d: _t(s, d, "part").cube("p_brand", "p_type").agg(F.count(F.lit(1)).alias("n")),
    "op_unpivot": lambda s, d: _t(s, d, "part").select("p_partkey", F.col("p_size").cast("string").alias("p_size"), "p_brand").unpivot("p_partkey", ["p_size", "p_brand"], "attribute", "v"),
    "op_window": _window,
    "op_topk": lambda s, d: _t(s, d, "orders").select("o_orderkey", "o_totalprice").orderBy(F.desc("o_totalprice"), "o_orderkey").limit(10),
    "op_string": lambda s, d: _t(s, d, "pages").select("page_id", F.regexp_extract("url", "^https?://([^/]+)", 1).alias("host"), F.length("html").cast("long").alias("chars"), F.md5("url").alias("key")),
    "op_date": lambda s, d: _t(s, d, "orders").groupBy(F.year("o_orderdate").cast("long").alias("y"), F.quarter("o_orderdate").cast("long").alias("q")).agg(F.count(F.lit(1)).alias("n")),
    "op_nulls": lambda s, d: _t(s, d, "documents").join(_t(s, d, "labels"), "doc_id", "left").groupBy(F.coalesce(F.col("quality").cast("long"), F.lit(-1)).alias("quality")).agg(F.count(F.lit(1)).alias("n")),
    "op_json": lambda s, d: _t(s, d, "events").groupBy(F.get_json_object("props", "$.k").cast("long").alias("k")).agg(F.count(F.lit(1)).alias("n")),
    "op_majority": lambda s, d: majority(_t(s, d, "orders"), ["o_custkey"], "o_orderstatus"),
    "op_groupby_reduce": lambda s, d: group_by_determined(_t(s, d, "customer").join(_t(s, d, "nation"), F.col("c_nationkey") == F.col("n_nationkey")), ["n_nationkey"], ["n_name", "n_regionkey"], F.count(F.lit(1)).alias("n")),
    "op_cover_diff": lambda s, d: cover_difference(*(_t(s, d, "orders").where(F.col("o_orderstatus") == status).select(F.col("o_custkey").cast("string").alias("lhs"), F.col("o_orderpriority").alias("rhs")) for status in "FO")),
    "op_bits": lambda s, d: _t(s, d, "part").select("p_partkey", F.bit_count(F.col("p_partkey").bitwiseAND(F.lit(15))).cast("long").alias("bits"), names_column(F.col("p_partkey"), ["w", "x", "y", "z"]).alias("names")),
    "udf_mask_names": lambda s, d: _t(s, d, "part").select("p_partkey", mask_names(["w", "x", "y", "z"])(F.col("p_partkey") % 16).alias("names")),
    "udtf_discover": _udtf,
}

_NAMES = "concat_ws(',', CASE WHEN p_partkey & 1 > 0 THEN 'w' END, CASE WHEN p_partkey & 2 > 0 THEN 'x' END, CASE WHEN p_partkey & 4 > 0 THEN 'y' END, CASE WHEN p_partkey & 8 > 0 THEN 'z' END) AS names"

_CUSTOMERS_OF = "SELECT CAST(o_custkey AS VARCHAR) AS lhs, o_orderpriority AS rhs FROM orders WHERE o_orderstatus = '{}'"

SQL: dict[str, str] = {
    "op_project": "SELECT o_orderkey AS key, CAST(year(o_orderdate) AS BIGINT) AS y, o_totalprice * 2 AS twice FROM orders",
    "op_filter": "SELECT p_partkey FROM part WHERE p_size BETWEEN 5 AND 20 AND p_brand IN ('Brand#11', 'Brand#12', 'Brand#13') AND p_name LIKE '%a%' AND p_type IS NOT NULL",
    "op_join_full": "SELECT c_nationkey, s_nationkey FROM (SELECT DISTINCT c_nationkey FROM customer) AS c FULL JOIN (SELECT DISTINCT s_nationkey FROM supplier) AS s ON c_nationkey = s_nationkey",
    "op_join_nullsafe": "SELECT CAST(coalesce(quality, -1) AS BIGINT) AS q, count(*) AS n FROM documents d LEFT JOIN labels l ON d.doc_id = l.doc_id WHERE quality IS NULL OR quality IN (SELECT quality FROM labels) GROUP BY 1",
    "op_array": "SELECT vec_id AS id, CAST(len(embedding) AS BIGINT) AS dim, CAST(len([x FOR x IN embedding IF x > 0]) AS BIGINT) AS above FROM embeddings",
    "op_map": "SELECT n_regionkey, count(*) AS n, string_agg(n_name, ',' ORDER BY n_nationkey) AS names FROM nation GROUP BY 1",
    "op_hash_sample": "SELECT l_orderkey, count(*) AS class_size FROM lineitem WHERE md5(CAST(l_orderkey AS VARCHAR))[1] = '0' GROUP BY 1",
    "op_grouping_sets": "SELECT p_brand, p_type, count(*) AS n FROM part GROUP BY GROUPING SETS ((p_brand), (p_type), (p_brand, p_type))",
    "op_pivot": "SELECT o_custkey, " + ", ".join(f"count(*) FILTER (o_orderstatus = '{c}') AS n_{c.lower()}" for c in "FOP") + " FROM orders GROUP BY 1",
    "op_set_operations": "SELECT k, 'both' AS how FROM (SELECT c_nationkey AS k FROM customer INTERSECT SELECT s_nationkey FROM supplier) AS a UNION ALL SELECT k, 'more' FROM (SELECT c_nationkey AS k FROM customer EXCEPT ALL SELECT s_nationkey FROM supplier) AS b UNION ALL SELECT k, 'any' FROM (SELECT c_nationkey AS k FROM customer UNION SELECT s_nationkey FROM supplier) AS c",
    "op_rank": "SELECT p_partkey, rank() OVER w AS rank, dense_rank() OVER w AS dense, round(percent_rank() OVER w, 9) AS pct, ntile(4) OVER (PARTITION BY p_brand ORDER BY p_size, p_partkey) AS quarter FROM part WINDOW w AS (PARTITION BY p_brand ORDER BY p_size)",
    "udaf_fd_holds": "SELECT o_orderpriority, bool_and(same) AS valid FROM (SELECT o_orderpriority, min(o_orderstatus) = max(o_orderstatus) AS same FROM orders GROUP BY o_orderpriority, o_custkey) AS g GROUP BY 1",
    "op_scan": "SELECT l_orderkey, l_linenumber, l_quantity FROM lineitem WHERE l_quantity < 10 AND l_returnflag = 'R'",
    "op_join": "SELECT c_mktsegment, count(*) AS n, round(sum(o_totalprice), 2) AS total FROM orders LEFT JOIN customer ON o_custkey = c_custkey GROUP BY 1",
    "op_semi": "SELECT c_custkey FROM customer WHERE EXISTS (SELECT 1 FROM orders WHERE o_custkey = c_custkey)",
    "op_anti": "SELECT c_custkey FROM customer WHERE NOT EXISTS (SELECT 1 FROM orders WHERE o_custkey = c_custkey)",
    "op_asof": "SELECT c.event_id, (SELECT p.value FROM events p WHERE p.event_type = 'purchase' AND p.user_id = c.user_id AND p.ts <= c.ts ORDER BY p.ts DESC LIMIT 1) AS last_value FROM events c WHERE c.event_type = 'click'",
    "op_range_join": "SELECT p_partkey, s_suppkey FROM part, supplier WHERE abs(p_retailprice - s_acctbal) <= 20.0",
    "op_agg": "SELECT l_suppkey, count(*) AS n, min(l_quantity) AS lo, max(l_quantity) AS hi, count(DISTINCT l_partkey) AS parts, CAST(bit_or(l_linenumber) AS BIGINT) AS lines FROM lineitem GROUP BY 1",
    "op_rollup": "SELECT l_returnflag, l_linestatus, count(*) AS n, CAST(grouping(l_returnflag, l_linestatus) AS BIGINT) AS absent FROM lineitem GROUP BY ROLLUP (l_returnflag, l_linestatus)",
    "op_cube": "SELECT p_brand, p_type, count(*) AS n FROM part GROUP BY CUBE (p_brand, p_type)",
    "op_unpivot": "SELECT p_partkey, 'p_size' AS attribute, CAST(p_size AS VARCHAR) AS v FROM part UNION ALL SELECT p_partkey, 'p_brand', p_brand FROM part",
    "op_window": "SELECT o_orderkey, row_number() OVER w AS rn, lag(o_orderkey) OVER w AS before, count(*) OVER (PARTITION BY o_custkey) AS class_size FROM orders WINDOW w AS (PARTITION BY o_custkey ORDER BY o_orderdate, o_orderkey)",
    "op_topk": "SELECT o_orderkey, o_totalprice FROM orders ORDER BY o_totalprice DESC, o_orderkey LIMIT 10",
    "op_string": "SELECT page_id, regexp_extract(url, '^https?://([^/]+)', 1) AS host, length(html) AS chars, md5(url) AS key FROM pages",
    "op_date": "SELECT CAST(year(o_orderdate) AS BIGINT) AS y, CAST(quarter(o_orderdate) AS BIGINT) AS q, count(*) AS n FROM orders GROUP BY 1, 2",
    "op_nulls": "SELECT CAST(coalesce(quality, -1) AS BIGINT) AS quality, count(*) AS n FROM documents d LEFT JOIN labels l ON d.doc_id = l.doc_id GROUP BY 1",
    "op_json": "SELECT CAST(json_extract_string(props, '$.k') AS BIGINT) AS k, count(*) AS n FROM events GROUP BY 1",
    "op_majority": "SELECT o_custkey, max(o_orderstatus) FILTER (r = 1) AS o_orderstatus, count(*) AS n_values FROM (SELECT o_custkey, o_orderstatus, row_number() OVER (PARTITION BY o_custkey ORDER BY count(*) DESC, o_orderstatus) AS r FROM orders GROUP BY 1, 2) AS g GROUP BY 1",
    "op_groupby_reduce": "SELECT n_nationkey, n_name, n_regionkey, count(*) AS n FROM customer JOIN nation ON c_nationkey = n_nationkey GROUP BY 1, 2, 3",
    "op_cover_diff": " UNION ALL ".join(f"SELECT *, '{side}' AS side FROM ({_CUSTOMERS_OF.format(own)} EXCEPT ALL {_CUSTOMERS_OF.format(other)}) AS {side}_only" for side, own, other in (("left", "F", "O"), ("right", "O", "F"))),
    "op_bits": f"SELECT p_partkey, CAST(bit_count(p_partkey & 15) AS BIGINT) AS bits, {_NAMES} FROM part",
    "udf_mask_names": f"SELECT p_partkey, {_NAMES} FROM part",
    "udtf_discover": "SELECT lhs, rhs, 1::BIGINT AS lhs_size FROM (VALUES ('n_nationkey', 'n_name'), ('n_name', 'n_nationkey'), ('n_nationkey', 'n_regionkey'), ('n_name', 'n_regionkey')) AS v(lhs, rhs)",
}
