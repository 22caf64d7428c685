"""Queries over whole tables against brute force, on tables made here."""

from __future__ import annotations

import random
from collections import Counter
from itertools import combinations

import duckdb
import pytest

from fdscope import oracles, workloads
from fdscope.discover.api import discover
from fdscope.operators import ops
from fdscope.plans import agree, validate
from fdscope.plans.relation import encode
from fdscope.sources import tables


@pytest.fixture(scope="module")
def orders(spark, tmp_path_factory):
    rng = random.Random(5)
    rows = [(n, rng.randrange(9), rng.choice("FOP"), rng.randrange(40), rng.randrange(20), rng.randrange(3)) for n in range(300)]
    folder = str(tmp_path_factory.mktemp("orders"))
    spark.createDataFrame(rows, ", ".join(f"{c} {'string' if c == 'o_orderstatus' else 'long'}" for c in oracles.COLUMNS["orders"])).write.parquet(f"{folder}/orders.parquet")
    return folder, rows


def test_partition_stats_of_all_sets(spark, orders):
    folder, rows = orders
    found = workloads.QUERIES["part_stats"](spark, folder)
    want = {}
    for mask in range(1 << 6):
        sizes = Counter(tuple(v for i, v in enumerate(r) if mask >> i & 1) for r in rows).values()
        want[mask] = (len(sizes), sum(w >= 2 for w in sizes), sum(w for w in sizes if w >= 2))
    assert found.columns == ["lhs_mask", "ndv", "classes", "size"]
    assert {r.lhs_mask: (r.ndv, r.classes, r["size"]) for r in found.collect()} == want


@pytest.mark.parametrize("repeated", [False, True])
def test_all_pairs_are_counted_beyond_the_rows_that_are_compared(spark, monkeypatch, repeated):
    rng = random.Random(8)
    rows = [(n // (1 + repeated), rng.randrange(3) * (not repeated), None if n % 7 < 2 else n % 5, n % 2, 1) for n in range(60)]
    rel = encode(spark.createDataFrame(rows, "a long, b long, c long, d long, e long"))
    want = Counter(sum(1 << i for i in range(5) if x[i] == y[i]) for x, y in combinations(rows, 2))
    compared = {m: discover(rel, m).fds for m in ("agree_classic", "agree_cover", "agree_sorted")}
    monkeypatch.setattr(agree, "MAX_PAIR_ROWS", 20)
    assert {r.mask: r.pairs for r in agree.agree_sets(rel).collect()} == {m: c for m, c in want.items() if m != rel.full}
    for name, fds in compared.items():
        found = discover(rel, name)
        assert found.complete and found.fds == fds, name


def test_cover_difference_reads_both_lists_from_orders(spark, orders):
    folder, rows = orders
    f, o = (Counter((str(r[1]), r[5]) for r in rows if r[2] == status) for status in "FO")
    want = Counter({(*k, "left"): n for k, n in (f - o).items()}) + Counter({(*k, "right"): n for k, n in (o - f).items()})
    found = ops.QUERIES["op_cover_diff"](spark, folder)
    assert found.inputFiles() and Counter((r.lhs, int(r.rhs), r.side) for r in found.collect()) == want


def test_candidates_are_tried_on_shares_of_the_rows_first(spark, monkeypatch):
    rng = random.Random(4)
    rows = [(n // 2, n // 2 * 3, rng.randrange(4), rng.randrange(3), n % 12 // 4) for n in range(2000)]
    rel = encode(spark.createDataFrame(rows, "a long, b long, c long, d long, e long"))
    want = discover(rel, "lattice").fds
    asked = []

    def seen(rel_, pairs, rows=None, fixed=0):
        asked.extend(pairs)
        return real(rel_, pairs, rows, fixed)

    real = validate.candidates
    monkeypatch.setattr(validate, "candidates", seen)
    for values in (1 << 30, 100):
        monkeypatch.setattr(validate, "SHARE_VALUES", values)
        for name, least in (("lattice", "STAGED_FROM"), ("dynamic_hybrid", "")):
            asked.clear()
            monkeypatch.setattr(validate, "SHARE_ROWS", 10)
            monkeypatch.setattr(validate.staged, "__defaults__", (None, 0, 0, 16))
            found = discover(rel, name, **({"staged_from": 0} if not least else {}))
            assert found.complete and found.fds == want
            if name == "lattice":
                few = len(asked)
                monkeypatch.setattr(validate, "SHARE_ROWS", 1 << 30)
                monkeypatch.setattr(validate.staged, "__defaults__", (None, 0, 1 << 60, 16))
                asked.clear()
                assert discover(rel, name).fds == want and few < len(asked)


def test_texts_do_not_go_through_the_join_with_labels(spark, tmp_path):
    texts = ["a", "a", None, "", "long " * 500, "é", "b", "c"]
    spark.createDataFrame([(n, x, "en", None if n == 3 else "web", n % 3) for n, x in enumerate(texts)], "doc_id long, text string, lang string, source string, n_chars int").write.parquet(f"{tmp_path}/documents.parquet")
    spark.createDataFrame([(0, 1, 0), (1, None, 1), (1, 0, 1), (4, 1, None), (99, 1, 1)], "doc_id long, quality int, toxic int").write.parquet(f"{tmp_path}/labels.parquet")
    found = tables.fixture(spark, str(tmp_path), "docs_labels")
    want = spark.sql(tables.FIXTURES["docs_labels"], **{t: tables.table(spark, str(tmp_path), t) for t in ("documents", "labels")})
    assert found.schema == want.schema and Counter(found.collect()) == Counter(want.collect())
    join = found._jdf.queryExecution().optimizedPlan()
    while "Join" not in join.nodeName():
        join = join.children().head()
    assert "text_md5#" in join.output().mkString(" ") and " text#" not in f" {join.output().mkString(' ')}"


@pytest.fixture(scope="module")
def many_rows(spark, tmp_path_factory):
    """Tables of more rows than are compared pair by pair."""
    folder = str(tmp_path_factory.mktemp("many"))
    made = {
        "supplier": "id AS s_suppkey, concat('Supplier#', id % 1000) AS s_name, cast(id % 25 AS int) AS s_nationkey, if(id % 11 = 0, null, id % 997 / 4D) AS s_acctbal",
        "labels": "id AS doc_id, cast(if(id % 13 = 0, null, id % 2) AS int) AS quality, cast(id % 3 = 0 AS int) AS toxic",
        "documents": "id + 500 AS doc_id, if(id % 17 = 0, null, concat('text ', id % 5000)) AS text, cast(id % 4 AS string) AS lang, cast(id % 10 AS string) AS source, 6 + id % 300 AS n_chars",
        "conversations": "id div 4 AS conv_id, id % 4 AS turn, if(id % 2 = 0, 'user', 'assistant') AS role, concat('says ', id % 3000) AS text",
    }
    for name, columns in made.items():
        spark.sql(f"SELECT {columns} FROM range({agree.MAX_PAIR_ROWS + 1000})").coalesce(1).write.parquet(f"{folder}/{name}.parquet")
    return folder


ON_PAIRS = (
    "fd_classic_docs_labels",
    "fd_cover_conversations_4c",
    "induct_orders_docs_labels",
    "fd_cover_docs_labels",
    "fd_sorted_docs_labels",
    "fd_classic_labels",
    "fd_cover_labels",
    "fd_classic_supplier",
    "fd_sorted_supplier",
    "fd_sorted_labels",
)


@pytest.mark.parametrize("name", ON_PAIRS)
def test_queries_on_row_pairs_equal_their_sql_beyond_the_rows_that_are_compared(spark, many_rows, name):
    found = Counter(map(tuple, workloads.QUERIES[name](spark, many_rows).collect()))
    with duckdb.connect() as con:
        for t in ("supplier", "labels", "documents", "conversations"):
            con.execute(f"CREATE VIEW {t} AS SELECT * FROM read_parquet('{many_rows}/{t}.parquet/*.parquet')")
        assert found and found == Counter(con.execute(workloads.SQL[name]).fetchall())
