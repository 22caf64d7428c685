"""The experiment workloads as queries, each beside the DuckDB statement that checks it."""

from __future__ import annotations

from collections.abc import Callable

from pyspark.sql import DataFrame, SparkSession, Window
from pyspark.sql import functions as F

from fdscope import oracles
from fdscope.discover import hybrid
from fdscope.discover.api import discover, discover_by
from fdscope.functions.attrset import code, mask_from_names, names_of
from fdscope.operators import cover, induction, measures, rank
from fdscope.plans import agree, partition, validate
from fdscope.plans.relation import NULLS, RID, Relation, encode, incompleteness
from fdscope.sources.tables import LINE_COLUMNS, WIDE_66, fixture, lineitem_rows, orders_rows

Query = Callable[[SparkSession, str], DataFrame]

#: Relations for which every scalable algorithm is run (MAIN: with more workloads on them), and small ones for row pairs too.
MAIN = ("orders", "part", "lineitem_8c", "customer_geo", "docs_labels")
MORE = ("region", "nation", "customer", "supplier", "events", "labels", "documents_5c", "conversations_4c", "order_calendar", "events_flat")
SMALL = ("supplier", "labels", "conversations_4c", "docs_labels", "lineitem_1000r")
THRESHOLDS = (0.5, 1.0, 2.0, 2.5, 3.0, 4.0, 5.0, float("inf"))


def relation(spark: SparkSession, sf_dir: str, name: str, null_policy: str = "eq") -> Relation:
    return encode(fixture(spark, sf_dir, name), null_policy)


def fd_query(name: str, algorithm: str, null_policy: str = "eq", **options) -> Query:
    return lambda spark, sf_dir: discover(relation(spark, sf_dir, name, null_policy), algorithm, **options).to_df(spark)


def canonical_of(rel: Relation) -> list[cover.FD]:
    return cover.canonical(hybrid.dynamic(rel).left_reduced(), reduced=True)


def _ratio_sweep(spark: SparkSession, sf_dir: str) -> DataFrame:
    """One row per threshold: number of dependencies, and whether the answer is the first one's."""
    rel, rows, first = relation(spark, sf_dir, "star_12c"), [], None
    for t in THRESHOLDS:
        found = hybrid.dynamic(rel, threshold=t).fds
        first = found if first is None else first
        rows.append((str(t), len(found), found == first))
    return spark.createDataFrame(rows, "threshold string, n_fds bigint, same boolean")


def _policies(spark: SparkSession, sf_dir: str) -> DataFrame:
    rel = relation(spark, sf_dir, "lineitem_8c")
    return spark.createDataFrame([(p, len(hybrid.dynamic(rel, refine=p).fds)) for p in ("ratio", "never", "always")], "policy string, n_fds bigint")


def _induct_orders(spark: SparkSession, sf_dir: str, name: str = "lineitem_1000r") -> DataFrame:
    """Non-FDs sorted, as a non-redundant cover, and as they come; synergized and classical: one number of dependencies."""
    rel = relation(spark, sf_dir, name)
    masks = [r["mask"] for r in agree.agree_sets(rel).orderBy("mask").collect()]
    rows = []
    for kind in ("synergized", "classic"):
        for order in ("sorted", "cover", "none"):
            if kind == "classic" and order == "none":
                continue
            rows.append((kind, order, sum(rhs.bit_count() for _, rhs in induction.induce(masks, rel.n, kind, order).fds())))
    return spark.createDataFrame(rows, "kind string, ordering string, n_fds bigint")


def _sharded(spark: SparkSession, sf_dir: str) -> DataFrame:
    rel = relation(spark, sf_dir, "docs_labels")
    found = induction.sharded(spark, agree.agree_sets(rel), rel.n)
    names = rel.names
    lhs = F.array_join(F.filter(F.array(*(F.when(F.col("lhs_mask").bitwiseAND(F.lit(1 << i).cast("long")) != 0, F.lit(c)) for i, c in enumerate(names))), lambda x: x.isNotNull()), ",")
    return found.select(lhs.alias("lhs"), F.element_at(F.array(*map(F.lit, names)), (F.col("rhs") + 1).cast("int")).alias("rhs"), F.bit_count("lhs_mask").cast("long").alias("lhs_size"))


def _counts(relations: dict[str, str]) -> Query:
    """relations: label -> SELECT. One row each."""

    def run(spark: SparkSession, sf_dir: str) -> DataFrame:
        rows = []
        for label, sql in relations.items():
            fds = hybrid.dynamic(encode(fixture(spark, sf_dir, sql))).left_reduced()
            rows.append((label, len(fds), cover.occurrences(fds)))
        return spark.createDataFrame(rows, "relation string, n_fds bigint, n_occurrences bigint")

    return run


def _counts_sql(relations: dict[str, str], columns: dict[str, tuple[str, ...]]) -> str:
    return " UNION ALL ".join(f"SELECT * FROM ({oracles.fd_count(sql, columns[label], label)}) AS part_{i}" for i, (label, sql) in enumerate(relations.items()))


ROW_STEPS = {f"rows_{n}": lineitem_rows(n, oracles.COLUMNS["lineitem_8c"]) for n in (1000, 5000, 20000, 60000, 200000)} | {"rows_all": "lineitem_8c"}
COLUMN_STEPS = {f"columns_{c}": lineitem_rows(10_000, c) for c in (4, 6, 8)}
#: 0 stands for the whole table.
CURVE_ROWS = {n: orders_rows(n) for n in (1000, 4000, 15000, 60000)} | {0: "orders_nullable"}


def _closures(name: str) -> Query:
    def run(spark: SparkSession, sf_dir: str) -> DataFrame:
        rel = relation(spark, sf_dir, name)
        return cover.closures(spark, canonical_of(rel), rel.n)

    return run


STATS_OF = ("orders", "part", "customer_geo", "docs_labels", "lineitem_1000r", "lineitem_8c")


def _cover_stats(spark: SparkSession, sf_dir: str) -> DataFrame:
    """Left-reduced and canonical sizes of several relations; the canonical cover is tested on the way."""
    rows = []
    for name in STATS_OF:
        reduced = hybrid.dynamic(relation(spark, sf_dir, name)).left_reduced()
        small = cover.canonical(reduced, reduced=True)
        s = cover.cover_stats(reduced, small)
        good = cover.equivalent(reduced, small) and cover.is_canonical(small)
        rows.append((name, s["fds_reduced"], s["occ_reduced"], s["fds_canonical"] <= s["fds_reduced"], s["pct_occ"] <= 100.0, good))
    return spark.createDataFrame(rows, "relation string, n_fds bigint, n_occurrences bigint, fewer boolean, shorter boolean, is_canonical boolean")


def _cover_sizes(spark: SparkSession, sf_dir: str) -> DataFrame:
    rows = []
    for name in ("orders", "part", "customer_geo", "order_calendar", "docs_labels", "lineitem_1000r", "lineitem_8c"):
        reduced = hybrid.dynamic(relation(spark, sf_dir, name)).left_reduced()
        s = cover.cover_stats(reduced, cover.canonical(reduced, reduced=True))
        rows.append((name, s["fds_reduced"], s["occ_reduced"], s["fds_canonical"], s["occ_canonical"], round(s["pct_fds"], 2), round(s["pct_occ"], 2)))
    return spark.createDataFrame(rows, "relation string, fds_reduced bigint, occ_reduced bigint, fds_canonical bigint, occ_canonical bigint, pct_fds double, pct_occ double")


def _ranked_rows(spark: SparkSession, sf_dir: str, name: str) -> DataFrame:
    rel = relation(spark, sf_dir, name)
    return rank.fd_redundancy(spark, rel, hybrid.dynamic(rel).left_reduced())


def _dataset(name: str) -> Query:
    def run(spark: SparkSession, sf_dir: str) -> DataFrame:
        rel = relation(spark, sf_dir, name)
        return rank.dataset_redundancy(rel, canonical_of(rel))

    return run


def _curve(spark: SparkSession, sf_dir: str) -> DataFrame:
    parts = []
    for n, sql in CURVE_ROWS.items():
        rel = encode(fixture(spark, sf_dir, sql))
        parts.append((n, rel, hybrid.dynamic(rel).left_reduced()))
    return rank.threshold_curve(spark, parts)


SINGLES = (("customer_geo", "", "src"), ("customer_geo", "c_nationkey", "n_name"), ("docs_labels", "text_md5", "lang"), ("docs_labels", "text_md5,quality", "toxic"), ("geo_nullable", "c_nationkey", "n_name"))


def _single(spark: SparkSession, sf_dir: str) -> DataFrame:
    rows = []
    for name, lhs, rhs in SINGLES:
        rel = relation(spark, sf_dir, name)
        counts = rank.redundancy_counts(rel, [(mask_from_names(lhs, rel.names), mask_from_names(rhs, rel.names))])
        rows += [(name, lhs, rhs, *c[2:]) for c in counts]
    return spark.createDataFrame(rows, "relation string, lhs string, rhs string, red bigint, red_nonnull bigint, red_nonull_both bigint")


def _single_sql() -> str:
    from fdscope.sources.tables import duckdb_sql

    parts = []
    for name, lhs, rhs in SINGLES:
        sides = [c for c in lhs.split(",") if c]
        group = f"GROUP BY {', '.join(sides)}" if sides else ""
        clear = " AND ".join(f"{c} IS NOT NULL" for c in [*sides, rhs])
        parts.append(
            f"SELECT '{name}' AS relation, '{lhs}' AS lhs, '{rhs}' AS rhs, CAST(sum(w) AS BIGINT) AS red, CAST(sum(a) AS BIGINT) AS red_nonnull, CAST(sum(b) AS BIGINT) AS red_nonull_both FROM "
            f"(SELECT count(*) AS w, count({rhs}) AS a, count(*) FILTER ({clear}) AS b FROM ({duckdb_sql(name)}) AS given {group}) AS g WHERE w >= 2"
        )
    return " UNION ALL ".join(parts)


def _null_red(spark: SparkSession, sf_dir: str) -> DataFrame:
    rel = relation(spark, sf_dir, "docs_labels", "neq")
    return rank.dataset_redundancy(rel, canonical_of(rel)).select("n_values", "red")


def _codes(spark: SparkSession, sf_dir: str) -> DataFrame:
    """Dense codes of orders: per attribute the number of codes, the least and the greatest, and rows per code against rows per value."""
    rel = encode(fixture(spark, sf_dir, "orders"), mode="dense")
    cells = rel.df.select(F.explode(F.array(*(F.struct(F.lit(rel.names[i]).alias("attribute"), F.col(code(i)).alias("v")) for i in range(rel.n)))).alias("k")).select("k.*")
    per = cells.groupBy("attribute", "v").agg(F.count(F.lit(1)).alias("w"))
    return per.groupBy("attribute").agg(F.count(F.lit(1)).alias("n_codes"), F.min("v").alias("least"), F.max("v").alias("greatest"), F.sum(F.col("w") * F.col("w")).alias("sum_squares"))


def _codes_sql() -> str:
    return " UNION ALL ".join(
        f"SELECT '{c}' AS attribute, count(*) AS n_codes, 1::BIGINT AS least, count(*)::BIGINT AS greatest, sum(w * w)::BIGINT AS sum_squares FROM (SELECT count(*) AS w FROM orders GROUP BY {c}) AS g" for c in oracles.COLUMNS["orders"]
    )


def _partition_stats(spark: SparkSession, sf_dir: str) -> DataFrame:
    rel = relation(spark, sf_dir, "orders")
    rest = partition.stats(rel, list(range(1, 1 << rel.n))).drop("largest")
    return rest.unionByName(spark.createDataFrame([(0, 1, 1, rel.n_rows)], "lhs_mask bigint, ndv bigint, classes bigint, size bigint"))


def _class_profile(classes: DataFrame) -> DataFrame:
    return classes.groupBy("cls").agg(F.count(F.lit(1)).alias("w")).groupBy("w").agg(F.count(F.lit(1)).alias("n_classes"))


def _refined(spark: SparkSession, sf_dir: str) -> DataFrame:
    """Classes of l_suppkey refined by l_discount, then l_tax: how many of each size."""
    rel = relation(spark, sf_dir, "lineitem_8c")
    rows = partition.anchor(rel, 1 << 1)
    rows = partition.refine(partition.refine(rows, 1 << 1, 4), 1 << 1 | 1 << 4, 5)
    w = Window.partitionBy(code(1), code(4), code(5))
    return _class_profile(rows.select(F.min(RID).over(w).alias("cls")))


def _product(spark: SparkSession, sf_dir: str) -> DataFrame:
    rel = relation(spark, sf_dir, "lineitem_8c")
    return _class_profile(partition.product(partition.stripped(rel, 1 << 1 | 1 << 4), partition.stripped(rel, 1 << 1 | 1 << 5)))


REFINED_SQL = """SELECT w, count(*) AS n_classes FROM (SELECT count(*) AS w FROM lineitem GROUP BY l_suppkey, l_discount, l_tax) AS g WHERE w >= 2 GROUP BY w"""


def _agree_sets(spark: SparkSession, sf_dir: str, name: str = "lineitem_1000r") -> DataFrame:
    return agree.agree_sets(relation(spark, sf_dir, name))


def _maximal(spark: SparkSession, sf_dir: str, name: str = "lineitem_1000r") -> DataFrame:
    rel = relation(spark, sf_dir, name)
    return agree.maximal_masks(agree.agree_sets(rel), rel.n)


HELD = (("o_orderkey", "o_custkey"), ("o_custkey", "o_orderstatus"), ("o_totalprice", "o_orderpriority"), ("o_totalprice", "o_custkey"), ("o_custkey,o_orderdate", "o_totalprice"))


def _holds(spark: SparkSession, sf_dir: str) -> DataFrame:
    rel = relation(spark, sf_dir, "orders")
    rows = [(lhs, rhs, validate.holds(rel, mask_from_names(lhs, rel.names), mask_from_names(rhs, rel.names))) for lhs, rhs in HELD]
    return spark.createDataFrame(rows, "lhs string, rhs string, valid boolean")


HOLDS_SQL = " UNION ALL ".join(f"SELECT '{lhs}' AS lhs, '{rhs}' AS rhs, NOT EXISTS (SELECT 1 FROM orders GROUP BY {lhs} HAVING count(DISTINCT {rhs}) > 1) AS valid" for lhs, rhs in HELD)


def _mapping(spark: SparkSession, sf_dir: str) -> DataFrame:
    rel = relation(spark, sf_dir, "orders")
    return validate.mapping(rel, mask_from_names("o_totalprice", rel.names), rel.full & ~mask_from_names("o_totalprice", rel.names))


MAPPING_SQL = " UNION ALL ".join(f"SELECT '{c}' AS attribute, NOT EXISTS (SELECT 1 FROM orders GROUP BY o_totalprice HAVING count(DISTINCT {c}) > 1) AS valid" for c in oracles.COLUMNS["orders"] if c != "o_totalprice")


def _violations(spark: SparkSession, sf_dir: str) -> DataFrame:
    rel = relation(spark, sf_dir, "orders")
    bad = validate.violations(rel, mask_from_names("o_custkey,o_orderstatus", rel.names), rel.names.index("o_orderpriority"))
    return bad.agg(F.count(F.lit(1)).alias("n_rows"), F.count_distinct("cls").alias("n_classes"))


VIOLATIONS_SQL = """SELECT CAST(sum(w) AS BIGINT) AS n_rows, count(*) AS n_classes FROM (SELECT count(*) AS w FROM orders GROUP BY o_custkey, o_orderstatus HAVING min(o_orderpriority) <> max(o_orderpriority)) AS g"""


def _error(spark: SparkSession, sf_dir: str) -> DataFrame:
    rel = relation(spark, sf_dir, "orders")
    return validate.error_rate(rel, mask_from_names("o_custkey", rel.names), rel.names.index("o_orderstatus"))


ERROR_SQL = """SELECT round(1 - sum(most) / sum(n), 9)::DOUBLE AS g3 FROM (SELECT max(w) AS most, sum(w) AS n FROM (SELECT o_custkey, count(*) AS w FROM orders GROUP BY o_custkey, o_orderstatus) AS g GROUP BY o_custkey) AS h"""


def _roots(spark: SparkSession, sf_dir: str) -> DataFrame:
    rel = relation(spark, sf_dir, "customer_geo")
    v = validate.root(rel)
    return spark.createDataFrame([(n, not v.invalid >> i & 1) for i, n in enumerate(rel.names)], "attribute string, constant boolean")


ROOTS_SQL = "WITH f AS ({}) {}".format(
    "SELECT c_custkey, c_nationkey, c_mktsegment, n_name, n_regionkey, r_name, 'tpch' AS src FROM customer JOIN nation ON c_nationkey = n_nationkey JOIN region ON n_regionkey = r_regionkey",
    " UNION ALL ".join(f"SELECT '{c}' AS attribute, count(DISTINCT {c}) <= 1 AS constant FROM f" for c in oracles.COLUMNS["customer_geo"]),
)


def _neighbours(spark: SparkSession, sf_dir: str) -> DataFrame:
    """Pairs of the sorted neighbourhood per attribute over all rows, no sample and no split class: one less than the rows of each class."""
    rel, rows = relation(spark, sf_dir, "lineitem_11c"), []
    for i, name in enumerate(rel.names):  # one attribute's sort at a time, so that the disk holds one
        pairs = agree.neighbour_pairs(rel, columns=[i], max_rows=rel.n_rows, class_rows=max(1, rel.n_rows)).count()
        validate.drop_shuffles(spark)
        rows += [(name, pairs)] if pairs else []
    return spark.createDataFrame(rows, "attribute string, pairs bigint")


def _neighbours_sql() -> str:
    from fdscope.sources.tables import duckdb_sql

    f = duckdb_sql("lineitem_11c")
    return "SELECT * FROM (" + " UNION ALL ".join(f"SELECT '{c}' AS attribute, count(*) - count(DISTINCT {c}) AS pairs FROM ({f}) AS given" for c in LINE_COLUMNS) + ") AS u WHERE pairs > 0"


def _exists(spark: SparkSession, sf_dir: str) -> DataFrame:
    """The decision variant: is there a dependency with at most k attributes on the left?"""
    from fdscope.discover.api import exists_fd

    rel = relation(spark, sf_dir, "lineitem_8c")
    return spark.createDataFrame([(k, exists_fd(rel, k)) for k in (1, 3, 5)], "k bigint, found boolean")


EXISTS_SQL = f"WITH {oracles.cube_ctes('lineitem_8c')} SELECT CAST(k AS BIGINT) AS k, EXISTS (SELECT 1 FROM shown WHERE lhs_size <= k) AS found FROM (VALUES (1), (3), (5)) AS ks(k)"

WIDE = (
    "l_orderkey", "l_partkey", "l_suppkey", "l_linenumber", "l_quantity", "l_discount", "l_tax", "l_returnflag", "l_linestatus", "o_custkey", "o_orderstatus", "o_orderpriority",
    "p_brand", "p_type", "p_size", "s_nationkey", "c_nationkey", "c_mktsegment", "n_name", "n_regionkey",
)


def _trace(spark: SparkSession, sf_dir: str) -> DataFrame:
    return hybrid.dynamic(relation(spark, sf_dir, "lineitem_8c")).trace_df(spark)


def _incompleteness(spark: SparkSession, sf_dir: str) -> DataFrame:
    return incompleteness(fixture(spark, sf_dir, "docs_labels"))


INCOMPLETE_SQL = """SELECT count(*) FILTER (quality IS NULL OR toxic IS NULL) AS incomplete_rows, CAST((count(*) > count(quality))::INT + (count(*) > count(toxic))::INT AS BIGINT) AS incomplete_columns,
  CAST(2 * count(*) - count(quality) - count(toxic) AS BIGINT) AS null_values FROM documents d LEFT JOIN labels l ON d.doc_id = l.doc_id"""


def _costs(spark: SparkSession, sf_dir: str) -> DataFrame:
    """Work of both hybrids on one relation: pairs compared, candidates validated and refuted, labels."""
    rel, rows = relation(spark, sf_dir, "lineitem_8c"), []
    for name in ("dynamic_hybrid", "sampled_hybrid"):
        rows += measures.cost_rows(name, discover(rel, name))
    return spark.createDataFrame(rows, "algorithm string, measure string, value bigint")


def _by_group(spark: SparkSession, sf_dir: str) -> DataFrame:
    rows = fixture(spark, sf_dir, "SELECT n_regionkey, n_nationkey, n_name, 'x' AS one FROM {nation}")
    return discover_by(rows, "n_regionkey", ["n_nationkey", "n_name", "one"])


BY_GROUP_SQL = """SELECT n_regionkey, lhs, rhs, CAST(lhs_size AS BIGINT) AS lhs_size FROM (SELECT DISTINCT n_regionkey FROM nation) AS r,
  (VALUES ('n_name', 'n_nationkey', 1), ('n_nationkey', 'n_name', 1), ('', 'one', 0)) AS f(lhs, rhs, lhs_size)"""


def _keys(spark: SparkSession, sf_dir: str) -> DataFrame:
    rel = relation(spark, sf_dir, "orders")
    found = rank.keys(rel, hybrid.dynamic(rel).left_reduced())
    return spark.createDataFrame([(names_of(m, rel.names),) for m in found], "key string")


KEYS_SQL = f"""WITH {oracles.cube_ctes('orders')}, k AS (SELECT DISTINCT m, lhs FROM shown WHERE NOT EXISTS (SELECT 1 FROM cls WHERE cls.m = shown.m AND w >= 2))
SELECT lhs AS key FROM k a WHERE NOT EXISTS (SELECT 1 FROM k b WHERE b.m <> a.m AND (a.m & b.m) = b.m)"""


def _cells(spark: SparkSession, sf_dir: str) -> DataFrame:
    rel = relation(spark, sf_dir, "customer_geo")
    return rank.redundant_cells(rel, canonical_of(rel)).groupBy("column").agg(F.count(F.lit(1)).alias("cells"))


CELLS_SQL = """SELECT column_name AS column, count(*) AS cells FROM customer, (VALUES ('n_name'), ('n_regionkey'), ('r_name'), ('src'), ('c_nationkey')) AS v(column_name) GROUP BY 1"""


def _bcnf(spark: SparkSession, sf_dir: str) -> DataFrame:
    """Violators of Boyce-Codd normal form with what they force, most first."""
    rel = relation(spark, sf_dir, "customer_geo")
    bad = cover.violates_bcnf(canonical_of(rel), rel.n)
    counts = rank.multi_redundancy(rel, bad)
    return spark.createDataFrame([(names_of(lhs, rel.names), names_of(rhs, rel.names), red) for lhs, rhs, red in counts], "lhs string, rhs string, red bigint")


def _nulls_kept(spark: SparkSession, sf_dir: str) -> DataFrame:
    rel = relation(spark, sf_dir, "docs_labels")
    return rel.df.agg(*(F.count_if(F.col(NULLS).bitwiseAND(F.lit(1 << i).cast("long")) != 0).alias(c) for i, c in enumerate(rel.names)))


NULLS_SQL = "SELECT " + ", ".join(f"count(*) - count({c}) AS {c}" for c in oracles.COLUMNS["docs_labels"]) + " FROM (SELECT d.doc_id, lang, source, n_chars, md5(text) AS text_md5, quality, toxic FROM documents d LEFT JOIN labels l ON d.doc_id = l.doc_id) AS f"


def _all_queries() -> dict[str, tuple[Query, str | None]]:
    out: dict[str, tuple[Query, str | None]] = {}
    for t in (*MAIN, *MORE, "star_12c", "lineitem_1000r", "short_lhs"):
        out[f"fd_dynamic_{t}"] = fd_query(t, "dynamic_hybrid"), oracles.fd_list(t)
    out["fd_dynamic_lineitem_11c"] = fd_query("lineitem_11c", "dynamic_hybrid"), oracles.fd_list("lineitem_11c")
    out["fd_dynamic_wide_66"] = fd_query("wide_66", "dynamic_hybrid", max_lhs=1), oracles.single_fds("wide_66", WIDE_66)
    for t in (*MAIN, *MORE):
        out[f"fd_sampled_{t}"] = fd_query(t, "sampled_hybrid"), oracles.fd_list(t)
        out[f"fd_lattice_{t}"] = fd_query(t, "lattice"), oracles.fd_list(t)
    for t in SMALL:
        for mode in ("classic", "cover", "sorted"):
            out[f"fd_{mode}_{t}"] = fd_query(t, f"agree_{mode}"), oracles.fd_list(t)
    out["fd_lattice_short_lhs"] = fd_query("short_lhs", "lattice"), oracles.fd_list("short_lhs")
    out["fd_exhaustive_orders"] = fd_query("orders", "exhaustive"), oracles.fd_list("orders")
    out["fd_staged_lineitem_8c"] = fd_query("lineitem_8c", "dynamic_hybrid", staged_from=0), oracles.fd_list("lineitem_8c")
    out["fd_refined_star_12c"] = fd_query("star_12c", "dynamic_hybrid", refine="always"), oracles.fd_list("star_12c")
    for t in ("docs_labels", "orders_nullable", "geo_nullable"):
        out[f"fd_nulls_eq_{t}"] = fd_query(t, "dynamic_hybrid"), oracles.fd_list(t)
        out[f"fd_nulls_neq_{t}"] = fd_query(t, "dynamic_hybrid", "neq"), oracles.fd_list(t, null_policy="neq")
    out["fd_wide_small"] = fd_query("wide_small", "agree_sorted"), None
    out["fd_wide_small_bounded"] = fd_query("wide_small", "dynamic_hybrid", max_lhs=2), oracles.bounded_fd_list("wide_small", WIDE, 2)
    sweep = f"SELECT t AS threshold, n_fds, true AS same FROM ({oracles.fd_count('star_12c')}) AS c, (VALUES {', '.join(f"('{t}')" for t in THRESHOLDS)}) AS ts(t)"
    out["fd_ratio_sweep"] = _ratio_sweep, sweep
    out["fd_refine_policies"] = _policies, f"SELECT p AS policy, n_fds FROM ({oracles.fd_count('lineitem_8c')}) AS c, (VALUES ('ratio'), ('never'), ('always')) AS ps(p)"
    out["fd_rows"] = _counts(ROW_STEPS), _counts_sql(ROW_STEPS, dict.fromkeys(ROW_STEPS, oracles.COLUMNS["lineitem_8c"]))
    out["fd_columns"] = _counts(COLUMN_STEPS), _counts_sql(COLUMN_STEPS, {k: LINE_COLUMNS[: int(k.split("_")[1])] for k in COLUMN_STEPS})
    out["fd_exists"] = _exists, EXISTS_SQL
    out["fd_by_group"] = _by_group, BY_GROUP_SQL
    for name, t in (("induct_orders", "lineitem_1000r"), ("induct_orders_docs_labels", "docs_labels")):
        out[name] = (lambda s, d, t=t: _induct_orders(s, d, t)), f"SELECT kind, ordering, n_fds FROM ({oracles.fd_count(t)}) AS c, (VALUES ('synergized', 'sorted'), ('synergized', 'cover'), ('synergized', 'none'), ('classic', 'sorted'), ('classic', 'cover')) AS k(kind, ordering)"
    out["induct_sharded"] = _sharded, oracles.fd_list("docs_labels")
    for t in ("lineitem_8c", "customer_geo", "docs_labels"):
        out[f"cover_canonical_closures_{t}"] = _closures(t), oracles.closures(t)
    out["cover_stats"] = _cover_stats, " UNION ALL ".join(f"SELECT '{t}' AS relation, n_fds, n_occurrences, true AS fewer, true AS shorter, true AS is_canonical FROM ({oracles.fd_count(t)}) AS part_{i}" for i, t in enumerate(STATS_OF))
    out["cover_sizes"] = _cover_sizes, None
    for t in ("docs_labels", "documents_5c", "customer_geo", "geo_nullable"):
        out[f"red_dataset_{t}"] = _dataset(t), oracles.dataset_redundancy(t)
    for t in ("docs_labels", "orders_nullable", "customer_geo", "lineitem_8c"):
        out[f"red_ranked_{t}"] = (lambda s, d, t=t: rank.ranked(_ranked_rows(s, d, t))), oracles.ranked_order(t)
        out[f"red_histogram_{t}"] = (lambda s, d, t=t: rank.histogram(_ranked_rows(s, d, t))), oracles.histogram(t, rank.EDGES)
    out["red_triage_docs_labels"] = (lambda s, d: rank.triage(_ranked_rows(s, d, "docs_labels"))), oracles.triage("docs_labels")
    for t, c in (("docs_labels", "quality"), ("customer_geo", "r_name"), ("lineitem_8c", "l_linestatus")):
        out[f"red_for_column_{t}"] = (lambda s, d, t=t, c=c: rank.for_column(_ranked_rows(s, d, t), c)), oracles.for_column(t, c)
    out["red_curve_orders"] = _curve, oracles.curve(CURVE_ROWS, oracles.COLUMNS["orders_nullable"], rank.EDGES)
    out["red_single"] = _single, _single_sql()
    out["red_dataset_neq"] = _null_red, f"SELECT n_values, red FROM ({oracles.dataset_redundancy('docs_labels', 'neq')}) AS whole"
    out["red_cells_customer_geo"] = _cells, CELLS_SQL
    out["red_keys_orders"] = _keys, KEYS_SQL
    out["op_bcnf"] = _bcnf, None
    out["enc_codes"] = _codes, _codes_sql()
    out["enc_nulls"] = _nulls_kept, NULLS_SQL
    out["part_stats"] = _partition_stats, oracles.partition_stats("orders")
    out["part_refine"] = _refined, REFINED_SQL
    out["part_product"] = _product, REFINED_SQL
    out["agree_sets"] = _agree_sets, oracles.agree_sets("lineitem_1000r")
    out["agree_maximal"] = _maximal, oracles.maximal_masks("lineitem_1000r")
    out["agree_sets_docs_labels"] = (lambda s, d: _agree_sets(s, d, "docs_labels")), oracles.agree_sets("docs_labels")
    out["agree_maximal_docs_labels"] = (lambda s, d: _maximal(s, d, "docs_labels")), oracles.maximal_masks("docs_labels")
    out["neighbour_pairs"] = _neighbours, _neighbours_sql()
    out["fd_holds"] = _holds, HOLDS_SQL
    out["fd_mapping"] = _mapping, MAPPING_SQL
    out["fd_violations"] = _violations, VIOLATIONS_SQL
    out["fd_error_rate"] = _error, ERROR_SQL
    out["root_constants"] = _roots, ROOTS_SQL
    out["level_trace"] = _trace, None
    out["cost_measures"] = _costs, None
    out["incompleteness"] = _incompleteness, INCOMPLETE_SQL
    return out


_ALL = _all_queries()
QUERIES = {k: v[0] for k, v in _ALL.items()}
SQL = {k: v[1] for k, v in _ALL.items() if v[1]}
