"""Workloads that run over whole tables do not stop at the first rows."""

from __future__ import annotations

import random

import pytest

from fdscope import workloads
from fdscope.sources.tables import LINE_COLUMNS

N = 1500


@pytest.fixture(scope="module")
def lines(spark, tmp_path_factory):
    rng = random.Random(2)
    rows = [(n // 4, rng.randrange(200), rng.randrange(10), n % 4, rng.randrange(50), rng.randrange(9000), rng.randrange(11), rng.randrange(9), rng.randrange(3), n % 2, rng.randrange(90)) for n in range(N)]
    folder = str(tmp_path_factory.mktemp("tables"))
    spark.createDataFrame(rows, ", ".join(f"{c} long" for c in LINE_COLUMNS)).write.parquet(f"{folder}/lineitem.parquet")
    return folder, rows


def test_neighbour_pairs_cover_all_rows(spark, lines):
    folder, rows = lines
    got = {r.attribute: r.pairs for r in workloads.QUERIES["neighbour_pairs"](spark, folder).collect()}
    assert got == {c: N - len({r[i] for r in rows}) for i, c in enumerate(LINE_COLUMNS)}


def test_steps_reach_the_whole_table(spark, lines):
    folder, _ = lines
    assert workloads.fixture(spark, folder, workloads.ROW_STEPS["rows_all"]).count() == N
    assert workloads.CURVE_ROWS[0] == "orders_nullable" and "LIMIT" not in workloads._neighbours_sql()


def test_neighbour_pairs_sort_one_attribute_at_a_time(spark, lines, monkeypatch):
    asked = []
    real = workloads.agree.neighbour_pairs
    monkeypatch.setattr(workloads.agree, "neighbour_pairs", lambda rel, window=1, columns=None, **k: asked.append(columns) or real(rel, window, columns, **k))
    workloads.QUERIES["neighbour_pairs"](spark, lines[0])
    assert asked == [[i] for i in range(len(LINE_COLUMNS))]
