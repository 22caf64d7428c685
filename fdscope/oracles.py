"""DuckDB statements that answer the same questions by other means: CUBE over all attribute sets, or comparison of all row pairs."""

from __future__ import annotations

from collections.abc import Sequence

from fdscope.sources.tables import duckdb_sql

#: Columns of the relations that have oracles, in order.
COLUMNS: dict[str, tuple[str, ...]] = {
    "region": ("r_regionkey", "r_name"),
    "nation": ("n_nationkey", "n_name", "n_regionkey"),
    "customer": ("c_custkey", "c_name", "c_nationkey", "c_acctbal", "c_mktsegment"),
    "supplier": ("s_suppkey", "s_name", "s_nationkey", "s_acctbal"),
    "part": ("p_partkey", "p_name", "p_brand", "p_type", "p_size", "p_retailprice"),
    "orders": ("o_orderkey", "o_custkey", "o_orderstatus", "o_totalprice", "o_orderdate", "o_orderpriority"),
    "events": ("event_id", "ts", "user_id", "event_type", "value", "props"),
    "labels": ("doc_id", "quality", "toxic"),
    "documents_5c": ("doc_id", "text", "lang", "source", "n_chars"),
    "conversations_4c": ("conv_id", "turn", "role", "text"),
    "lineitem_8c": ("l_orderkey", "l_suppkey", "l_linenumber", "l_quantity", "l_discount", "l_tax", "l_returnflag", "l_linestatus"),
    "lineitem_1000r": ("l_orderkey", "l_partkey", "l_suppkey", "l_linenumber", "l_quantity", "l_extendedprice", "l_discount", "l_tax", "l_returnflag", "l_linestatus", "l_shipdate"),
    "lineitem_11c": ("l_orderkey", "l_partkey", "l_suppkey", "l_linenumber", "l_quantity", "l_extendedprice", "l_discount", "l_tax", "l_returnflag", "l_linestatus", "l_shipdate"),
    "customer_geo": ("c_custkey", "c_nationkey", "c_mktsegment", "n_name", "n_regionkey", "r_name", "src"),
    "order_calendar": ("o_orderkey", "o_orderdate", "y", "q", "m", "o_orderstatus", "o_orderpriority"),
    "events_flat": ("event_id", "user_id", "event_type", "value", "props", "k", "hr"),
    "docs_labels": ("doc_id", "lang", "source", "n_chars", "text_md5", "quality", "toxic"),
    "orders_nullable": ("o_orderkey", "o_custkey", "o_orderstatus", "o_orderdate", "o_orderpriority", "grp"),
    "geo_nullable": ("c_custkey", "c_nationkey", "c_mktsegment", "n_name", "n_regionkey", "r_name"),
    "star_12c": ("l_orderkey", "l_linenumber", "l_suppkey", "s_nationkey", "l_returnflag", "l_linestatus", "o_custkey", "o_orderdate", "c_mktsegment", "c_nationkey", "n_name", "n_regionkey"),
    "short_lhs": ("a", "b", "c", "d", "e", "f"),
}


#: Columns up to which one CUBE fits in memory whatever the rows.
CUBE_COLUMNS = 10


def relation_cte(name: str, columns: Sequence[str], null_policy: str = "eq") -> str:
    """rel(c0, ..): the columns under neutral names; with 'neq' every null becomes a text of its own row."""
    if null_policy == "eq":
        picked = ", ".join(f"{c} AS c{i}" for i, c in enumerate(columns))
        return f"rel AS (SELECT {picked} FROM ({duckdb_sql(name)}) AS given)"
    picked = ", ".join(f"coalesce('v' || CAST({c} AS VARCHAR), 'null of row ' || rn) AS c{i}" for i, c in enumerate(columns))
    return f"rel AS (SELECT {picked} FROM (SELECT *, row_number() OVER () AS rn FROM ({duckdb_sql(name)}) AS given) AS numbered)"


def stepwise_card_ctes(name: str, columns: Sequence[str], per: int = 64) -> str:
    """rel and card as in cube_ctes, for relations for which one CUBE takes too much memory: a recursion counts the classes of `per` attribute sets a step, told apart by
    64 bits of a hash of dense codes."""
    n = len(columns)
    ranks = ", ".join(f"CAST(dense_rank() OVER (ORDER BY c{i}) AS INTEGER) AS c{i}" for i in range(n))
    key = ", ".join(f"CASE WHEN ((pos.s * {per} + x) >> {i}) & 1 = 1 THEN c{i} ELSE 0 END" for i in range(n))
    step = f"SELECT pos.s AS s, pos.s * {per} + x AS m, count(DISTINCT hash({key})) AS card FROM {{pos}}, range({per}) AS r(x), coded WHERE pos.s < {(1 << n) // per} GROUP BY 1, 2"
    return f"""{relation_cte(name, columns)}, coded AS MATERIALIZED (SELECT {ranks} FROM rel),
card AS MATERIALIZED (WITH RECURSIVE steps AS ({step.format(pos="(SELECT CAST(0 AS BIGINT) AS s) AS pos")} UNION ALL {step.format(pos="(SELECT max(s) + 1 AS s FROM steps) AS pos")}) SELECT m, card FROM steps)"""


def _mask_of_grouping(n: int) -> str:
    return " + ".join(f"(CASE WHEN (gm >> {n - 1 - i}) & 1 = 0 THEN {1 << i} ELSE 0 END)" for i in range(n))


def cube_ctes(name: str, columns: Sequence[str] | None = None, null_policy: str = "eq", sizes: bool = False) -> str:
    """rel, cls (groups of all attribute sets), card(m, card), fd(m, i): the minimal dependencies; names(i, name)."""
    columns = columns or COLUMNS[name]
    n = len(columns)
    c = [f"c{i}" for i in range(n)]
    lists = ", ".join(c)
    extra = ""
    if sizes:  # whether the left side holds a null, and how many values of each attribute do not
        touched = " OR ".join(f"(((gm >> {n - 1 - i}) & 1) = 0 AND c{i} IS NULL)" for i in range(n))
        extra = f", {', '.join(f'count(r{i}) AS n{i}' for i in range(n))}"
        twice = f"(SELECT {lists}, {', '.join(f'c{i} AS r{i}' for i in range(n))} FROM rel) AS doubled"
        cube = f"grouped AS (SELECT grouping({lists}) AS gm, {lists}, count(*) AS w{extra} FROM {twice} GROUP BY CUBE ({lists})), cls AS (SELECT *, ({touched}) AS has_null, {_mask_of_grouping(n)} AS m FROM grouped)"
    else:
        cube = f"grouped AS (SELECT grouping({lists}) AS gm, count(*) AS w FROM rel GROUP BY CUBE ({lists})), cls AS (SELECT w, {_mask_of_grouping(n)} AS m FROM grouped)"
    names = ", ".join(f"({i}, '{column}')" for i, column in enumerate(columns))
    head = f"{relation_cte(name, columns, null_policy)}, {cube}, card AS (SELECT m, count(*) AS card FROM cls GROUP BY m)"
    if n > CUBE_COLUMNS and not sizes and null_policy == "eq" and not name.startswith("wide"):
        head = stepwise_card_ctes(name, columns)
    return f"""{head},
names(i, name) AS (VALUES {names}),
valid AS (SELECT a.m, i FROM card a, names JOIN card b ON b.m = (a.m | (1 << i)) WHERE (a.m >> i) & 1 = 0 AND a.card = b.card),
fd AS (SELECT v.m, v.i FROM valid v WHERE NOT EXISTS (SELECT 1 FROM names j, valid s WHERE (v.m >> j.i) & 1 = 1 AND s.i = v.i AND s.m = v.m - (1 << j.i))),
shown AS (SELECT fd.m, fd.i, coalesce((SELECT string_agg(name, ',' ORDER BY names.i) FROM names WHERE (fd.m >> names.i) & 1 = 1), '') AS lhs,
  (SELECT name FROM names WHERE names.i = fd.i) AS rhs, CAST(bit_count(fd.m) AS BIGINT) AS lhs_size FROM fd)"""


def fd_list(name: str, columns: Sequence[str] | None = None, null_policy: str = "eq") -> str:
    return f"WITH {cube_ctes(name, columns, null_policy)} SELECT lhs, rhs, lhs_size FROM shown"


def fd_count(name: str, columns: Sequence[str] | None = None, label: str | None = None) -> str:
    shown = f"'{label or name}' AS relation, " if label is not None else ""
    return f"WITH {cube_ctes(name, columns)} SELECT {shown}count(*) AS n_fds, CAST(coalesce(sum(lhs_size + 1), 0) AS BIGINT) AS n_occurrences FROM shown"


def bounded_fd_list(name: str, columns: Sequence[str], most: int) -> str:
    """Minimal dependencies with at most `most` attributes on the left, for relations too wide for CUBE: GROUPING SETS of bounded size."""
    from itertools import combinations

    n = len(columns)
    c = [f"c{i}" for i in range(n)]
    sets = ", ".join(f"({', '.join(s)})" for k in range(most + 2) for s in combinations(c, k))
    body = cube_ctes(name, columns).replace(f"GROUP BY CUBE ({', '.join(c)})", f"GROUP BY GROUPING SETS ({sets})")
    return f"WITH {body} SELECT lhs, rhs, lhs_size FROM shown WHERE lhs_size <= {most}"


def closures(name: str, columns: Sequence[str] | None = None) -> str:
    n = len(columns or COLUMNS[name])
    bits = " + ".join(f"(CASE WHEN (a.m >> {i}) & 1 = 1 OR a.card = (SELECT card FROM card b WHERE b.m = (a.m | {1 << i})) THEN {1 << i} ELSE 0 END)" for i in range(n))
    return f"WITH {cube_ctes(name, columns)} SELECT CAST(a.m AS BIGINT) AS lhs_mask, CAST({bits} AS BIGINT) AS closure_mask FROM card a"


def partition_stats(name: str, columns: Sequence[str] | None = None) -> str:
    return f"""WITH {cube_ctes(name, columns)} SELECT CAST(m AS BIGINT) AS lhs_mask, count(*) AS ndv, count(*) FILTER (w >= 2) AS classes,
  CAST(coalesce(sum(w) FILTER (w >= 2), 0) AS BIGINT) AS size FROM cls GROUP BY m"""


def redundancy(name: str, columns: Sequence[str] | None = None) -> str:
    """lhs, rhs, red, red_nonnull, red_nonull_both of every minimal dependency."""
    columns = columns or COLUMNS[name]
    n = len(columns)
    nn = "CASE i " + " ".join(f"WHEN {i} THEN n{i}" for i in range(n)) + " END"
    total = lambda what, more="": f"CAST(coalesce((SELECT sum({what}) FROM cls WHERE cls.m = shown.m AND w >= 2{more}), 0) AS BIGINT)"
    return f"""{cube_ctes(name, columns, sizes=True)}, red AS (SELECT lhs, rhs, lhs_size, {total("w")} AS red,
  {total(nn)} AS red_nonnull, {total(nn, " AND NOT has_null")} AS red_nonull_both FROM shown)"""


def ranked(name: str) -> str:
    return f"WITH {redundancy(name)} SELECT lhs, rhs, red, red_nonnull, red_nonull_both FROM red"


def ranked_order(name: str) -> str:
    return f"WITH {redundancy(name)} SELECT rank() OVER (ORDER BY red DESC) AS rank, lhs, rhs, red, red_nonnull, red_nonull_both FROM red"


def histogram(name: str, edges: Sequence[float]) -> str:
    upper = "CASE " + " ".join(f"WHEN 100.0 * red / most <= {e} THEN {e}" for e in edges[:-1]) + f" ELSE {edges[-1]} END"
    return f"WITH {redundancy(name)} SELECT CAST({upper} AS DOUBLE) AS upper, count(*) AS n_fds FROM red, (SELECT greatest(max(red), 1) AS most FROM red) GROUP BY 1"


def for_column(name: str, column: str) -> str:
    return f"WITH {redundancy(name)} SELECT lhs, lhs_size, red, red_nonull_both FROM red WHERE rhs = '{column}'"


def triage(name: str, suspicious: float = 5.0) -> str:
    return f"""WITH {redundancy(name)} SELECT lhs, rhs, red, red_nonnull, red_nonull_both, CASE WHEN red = 0 THEN 'key candidate' WHEN red_nonnull * 2 < red THEN 'mostly null'
  WHEN 100.0 * red / most <= {suspicious} THEN 'suspicious' ELSE 'relevant' END AS hint FROM red, (SELECT greatest(max(red), 1) AS most FROM red)"""


def curve(name_of: dict[int, str], columns: Sequence[str], edges: Sequence[float]) -> str:
    parts = []
    for n, name in name_of.items():
        inside = " UNION ALL ".join(
            f"SELECT CAST({n} AS BIGINT) AS n_rows, CAST({e} AS DOUBLE) AS upper, count(*) FILTER (100.0 * red / most <= {e}) AS n_fds, count(*) FILTER (100.0 * red_nonull_both / most <= {e}) AS n_fds_nonull FROM red, (SELECT greatest(max(red), 1) AS most FROM red)"
            for e in edges
        )
        parts.append(f"SELECT * FROM (WITH {redundancy(name, columns)} {inside}) AS part_{n}")
    return " UNION ALL ".join(parts)


def pair_ctes(name: str, columns: Sequence[str] | None = None, null_policy: str = "eq") -> str:
    """pairs(a, b, z): row numbers of all pairs and their agree masks; after cube_ctes."""
    columns = columns or COLUMNS[name]
    same = " + ".join(f"(CASE WHEN x.c{i} IS NOT DISTINCT FROM y.c{i} THEN {1 << i} ELSE 0 END)" for i in range(len(columns)))
    return f"""{cube_ctes(name, columns, null_policy)}, rows_ AS (SELECT *, row_number() OVER () AS rn FROM rel),
pairs AS (SELECT x.rn AS a, y.rn AS b, {same} AS z FROM rows_ x JOIN rows_ y ON x.rn < y.rn)"""


def agree_sets(name: str) -> str:
    full = (1 << len(COLUMNS[name])) - 1
    return f"WITH {pair_ctes(name)} SELECT CAST(z AS BIGINT) AS mask, count(*) AS pairs FROM pairs WHERE z <> {full} GROUP BY z"


def maximal_masks(name: str) -> str:
    full = (1 << len(COLUMNS[name])) - 1
    return f"""WITH {pair_ctes(name)}, masks AS (SELECT DISTINCT z FROM pairs WHERE z <> {full}), per AS (SELECT names.i AS attribute, z FROM masks, names WHERE (z >> names.i) & 1 = 0)
SELECT CAST(attribute AS INT) AS attribute, CAST(z AS BIGINT) AS mask FROM per p WHERE NOT EXISTS (SELECT 1 FROM per q WHERE q.attribute = p.attribute AND q.z <> p.z AND (p.z & q.z) = p.z)"""


def single_fds(name: str, columns: Sequence[str]) -> str:
    """Minimal dependencies with at most one attribute on the left, for relations of any width: values side by side in long form."""
    cells = " UNION ALL ".join(f"SELECT rn, {i} AS i, '{c}' AS name, CAST({c} AS VARCHAR) AS v FROM numbered" for i, c in enumerate(columns))
    return f"""WITH numbered AS (SELECT *, row_number() OVER () AS rn FROM ({duckdb_sql(name)}) AS given), cells AS MATERIALIZED ({cells}),
constant AS (SELECT name FROM cells GROUP BY name HAVING count(DISTINCT v) = 1),
per AS (SELECT a.name AS lhs, b.name AS rhs, a.v, min(b.v) = max(b.v) AS same FROM cells a JOIN cells b ON a.rn = b.rn AND a.i <> b.i GROUP BY 1, 2, 3),
held AS (SELECT lhs, rhs FROM per GROUP BY 1, 2 HAVING bool_and(same))
SELECT lhs, rhs, 1::BIGINT AS lhs_size FROM held WHERE rhs NOT IN (SELECT name FROM constant) UNION ALL SELECT '', name, 0::BIGINT FROM constant"""


def dataset_redundancy(name: str, null_policy: str = "eq") -> str:
    """Cells forced by some dependency, by comparing all row pairs: one agrees with another row on Z, and Z without its attribute determines it."""
    columns = COLUMNS[name]
    n = len(columns)
    there = (lambda i: f"c{i} IS NOT NULL") if null_policy == "eq" else (lambda i: f"c{i} NOT LIKE 'null of row %'")
    filled = "CASE i " + " ".join(f"WHEN {i} THEN {there(i)}" for i in range(n)) + " END"
    return f"""WITH {pair_ctes(name, null_policy=null_policy)}, zs AS (SELECT DISTINCT z FROM pairs),
forced AS (SELECT z, names.i FROM zs, names JOIN card big ON big.m = zs.z JOIN card small ON small.m = zs.z - (1 << names.i) WHERE (z >> names.i) & 1 = 1 AND big.card = small.card),
cells AS (SELECT a AS rn, i FROM pairs JOIN forced USING (z) UNION SELECT b, i FROM pairs JOIN forced USING (z)),
counted AS (SELECT count(*) AS red_with_null, count(*) FILTER ({filled}) AS red FROM cells JOIN rows_ USING (rn)), total AS (SELECT count(*) * {n} AS n_values FROM rel)
SELECT CAST(n_values AS BIGINT) AS n_values, red, red_with_null, round(100.0 * red / n_values, 4)::DOUBLE AS pct, round(100.0 * red_with_null / n_values, 4)::DOUBLE AS pct_with_null FROM counted, total"""
