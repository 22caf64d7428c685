"""Ranking of dependencies by the cells they make redundant.

A cell of attribute A is forced by a valid X -> A iff its row shares its X-value with another row. Three counts per dependency: all such
cells; those whose own value is not null; those in rows without a null on either side. For a set of dependencies cells are united.
"""

from __future__ import annotations

from collections.abc import Iterable, Sequence
from functools import reduce

from pyspark.sql import DataFrame, SparkSession, Window
from pyspark.sql import functions as F

from fdscope.functions.attrset import bits, has_bit, has_bit_sql, is_subset, names_of, word, word_names
from fdscope.operators.cover import FD
from fdscope.plans.partition import batches, cardinalities, keyed
from fdscope.plans.relation import NULLS, RID, Relation

#: Upper edges of the histogram, in percent of the largest count; a bin holds what is above the edge before.
EDGES = (0.0, 2.5, 5.0, 10.0, 15.0, 20.0, 40.0, 60.0, 80.0, 100.0)
RANK_SCHEMA = "lhs string, rhs string, red bigint, red_nonnull bigint, red_nonull_both bigint"


def class_counts(rel: Relation, sides: Sequence[FD]) -> DataFrame:
    """gid, cnt, n0 .., b0 ..: over the classes of two rows or more of each left side, rows; then per right-side attribute rows where it is not null, and rows
    where neither it nor the left side is."""
    width = max(rhs.bit_count() for _, rhs in sides)
    filled = lambda i: f"CAST(NOT {has_bit_sql(NULLS, i)} AS BIGINT)"
    slots: dict[str, list[str]] = {f"y{j}": [] for j in range(width)}
    slots["whole"] = []
    for lhs, rhs in sides:
        own = [filled(i) for i in bits(rhs)]
        for j in range(width):
            slots[f"y{j}"].append(own[j] if j < len(own) else "0L")
        slots["whole"].append(" * ".join(filled(i) for i in bits(lhs)) or "1L")
    rows = keyed(rel.df, [lhs for lhs, _ in sides], extra=slots)
    classes = rows.groupBy("gid", "a", "b").agg(F.count(F.lit(1)).alias("cnt"), F.max("whole").alias("whole"), *(F.sum(f"y{j}").alias(f"y{j}") for j in range(width))).where("cnt >= 2")
    sums = [f(j) for j in range(width) for f in (lambda j: F.sum(f"y{j}").alias(f"n{j}"), lambda j: F.sum(F.col(f"y{j}") * F.col("whole")).alias(f"b{j}"))]
    return classes.groupBy("gid").agg(F.sum("cnt").alias("cnt"), *sums)


def redundancy_counts(rel: Relation, fds: Iterable[FD]) -> list[tuple[int, int, int, int, int]]:
    """(left mask, right attribute, red, red_nonnull, red_nonull_both), one entry per dependency and right attribute."""
    by_lhs: dict[int, int] = {}
    for lhs, rhs in fds:
        by_lhs[lhs] = by_lhs.get(lhs, 0) | rhs & ~lhs
    out = []
    for batch in batches(sorted((f for f in by_lhs.items() if f[1]), key=lambda f: (f[1].bit_count(), f[0]))):
        found = {r["gid"]: r for r in class_counts(rel, batch).collect()}  # one row per left side
        for gid, (lhs, rhs) in enumerate(batch):
            r = found.get(gid)
            for j, i in enumerate(bits(rhs)):
                out.append((lhs, i, *((r["cnt"], r[f"n{j}"], r[f"b{j}"]) if r else (0, 0, 0))))
    return sorted(out)


def fd_redundancy(spark: SparkSession, rel: Relation, fds: Iterable[FD]) -> DataFrame:
    rows = [(names_of(lhs, rel.names), rel.names[i], a, b, c) for lhs, i, a, b, c in redundancy_counts(rel, fds)]
    return spark.createDataFrame(rows, RANK_SCHEMA)


def multi_redundancy(rel: Relation, fds: Iterable[FD]) -> list[tuple[int, int, int]]:
    """(left mask, right mask, red) of dependencies with several right attributes: their cells together."""
    single: dict[tuple[int, int], int] = {(lhs, i): red for lhs, i, red, _, _ in redundancy_counts(rel, fds)}
    return [(lhs, rhs, sum(single[lhs, i] for i in bits(rhs & ~lhs))) for lhs, rhs in fds]


def redundant_rows(rel: Relation, fds: Sequence[FD]) -> DataFrame:
    """_rid, _nulls, red_mask (several words for wide relations): the attributes of each row that the set of dependencies forces.

    Left sides that are keys force nothing and are left out. The others are dealt out in batches as narrow keys with the row's number; classes of two rows or more send
    their right sides back to their rows, where they are united. No window, and no copy of whole rows.
    """
    merged: dict[int, int] = {}
    for lhs, rhs in fds:
        merged[lhs] = merged.get(lhs, 0) | rhs & ~lhs
    sizes = cardinalities(rel, sorted(merged))
    always = merged.get(0, 0) if rel.n_rows >= 2 else 0
    masks, hits = word_names("red_mask", rel.n), None
    for batch in batches(sorted(m for m in merged if m and sizes[m][2])):
        dealt = keyed(rel.df, batch, [RID])
        classes = dealt.groupBy("gid", "a", "b").agg(F.count(F.lit(1)).alias("cnt")).where("cnt >= 2").drop("cnt")
        forced = [F.element_at(F.array(*(F.lit(word(merged[m], w)).cast("long") for m in batch)), F.col("gid") + 1).alias(c) for w, c in enumerate(masks)]
        part = dealt.join(classes, ["gid", "a", "b"]).select(RID, *forced)
        hits = part if hits is None else hits.unionByName(part)
    rows = rel.df.select(RID, *rel.null_words)
    if hits is None:
        return rows.select("*", *(F.lit(word(always, w)).cast("long").alias(c) for w, c in enumerate(masks)))
    united = hits.groupBy(F.col(RID).alias("_of")).agg(*(F.bit_or(c).alias(c) for c in masks))
    found = rows.join(united, F.col(RID) == F.col("_of"), "left")
    return found.select(RID, *rel.null_words, *(F.coalesce(F.col(c), F.lit(0)).bitwiseOR(F.lit(word(always, w)).cast("long")).alias(c) for w, c in enumerate(masks)))


def dataset_redundancy(rel: Relation, fds: Sequence[FD]) -> DataFrame:
    """n_values; red, pct without null cells; red_with_null, pct_with_null with them."""
    masks = word_names("red_mask", rel.n)
    every = reduce(lambda a, b: a + b, (F.bit_count(m) for m in masks)).cast("long")
    filled = reduce(lambda a, b: a + b, (F.bit_count(F.col(m).bitwiseAND(F.bitwise_not(F.col(x)))) for m, x in zip(masks, rel.null_words, strict=True))).cast("long")
    total = lambda c, name: F.coalesce(F.sum(c), F.lit(0)).cast("long").alias(name)
    sums = redundant_rows(rel, fds).agg(F.count(F.lit(1)).alias("n"), total(filled, "red"), total(every, "red_with_null"))
    values = (F.col("n") * rel.n).cast("long")
    pct = lambda c: F.round(F.lit(100.0) * F.col(c) / F.greatest(values, F.lit(1)), 4)
    return sums.select(values.alias("n_values"), "red", "red_with_null", pct("red").alias("pct"), pct("red_with_null").alias("pct_with_null"))


def redundant_cells(rel: Relation, fds: Sequence[FD]) -> DataFrame:
    """_rid, column: the forced cells themselves."""
    names = F.filter(F.array(*(F.when(has_bit("red_mask", i), F.lit(c)) for i, c in enumerate(rel.names))), lambda x: x.isNotNull())
    return redundant_rows(rel, fds).select(RID, F.explode(names).alias("column"))


def ranked(rows: DataFrame, by: str = "red") -> DataFrame:
    """rank, lhs, rhs and counts; equal counts share a rank."""
    return rows.withColumn("rank", F.rank().over(Window.orderBy(F.desc(by))).cast("long"))


def histogram(rows: DataFrame, by: str = "red", edges: Sequence[float] = EDGES) -> DataFrame:
    """upper, n_fds: dependencies by their share of the largest count."""
    most = rows.agg(F.greatest(F.max(by), F.lit(1)).alias("most"))
    share = rows.join(F.broadcast(most)).select((F.lit(100.0) * F.col(by) / F.col("most")).alias("share"))
    upper = F.lit(edges[-1])
    for e in reversed(edges[:-1]):
        upper = F.when(F.col("share") <= e, F.lit(e)).otherwise(upper)
    return share.groupBy(upper.alias("upper")).agg(F.count(F.lit(1)).alias("n_fds"))


def threshold_curve(spark: SparkSession, fragments: Sequence[tuple[int, Relation, Sequence[FD]]], edges: Sequence[float] = EDGES) -> DataFrame:
    """n_rows, upper, n_fds, n_fds_nonull: dependencies at or below each share of the largest count, with nulls counted and without, over growing fragments."""
    out = []
    for n, rel, fds in fragments:
        counts = redundancy_counts(rel, fds)
        most = max([c[2] for c in counts], default=0) or 1
        for e in edges:
            out.append((n, float(e), sum(100.0 * c[2] / most <= e for c in counts), sum(100.0 * c[4] / most <= e for c in counts)))
    return spark.createDataFrame(out, "n_rows bigint, upper double, n_fds bigint, n_fds_nonull bigint")


def for_column(rows: DataFrame, column: str) -> DataFrame:
    """lhs, lhs_size, red, red_nonull_both of one right-side column."""
    size = F.when(F.col("lhs") == "", F.lit(0)).otherwise(F.size(F.split("lhs", ",")))
    return rows.where(F.col("rhs") == column).select("lhs", size.cast("long").alias("lhs_size"), "red", "red_nonull_both")


def triage(rows: DataFrame, suspicious: float = 5.0) -> DataFrame:
    """Adds hint: 'key candidate' (nothing forced), 'mostly null', 'suspicious' (a small share of the largest count), or 'relevant'."""
    most = rows.agg(F.greatest(F.max("red"), F.lit(1)).alias("most"))
    hint = F.when(F.col("red") == 0, "key candidate").when(F.col("red_nonnull") * 2 < F.col("red"), "mostly null").when(F.lit(100.0) * F.col("red") / F.col("most") <= suspicious, "suspicious").otherwise("relevant")
    return rows.join(F.broadcast(most)).withColumn("hint", hint).drop("most")


def by_attribute(rel: Relation, fd: FD) -> list[tuple[str, int, int]]:
    """What each right-side attribute of one dependency brings: name, red, of which null."""
    return [(rel.names[i], red, red - filled) for _, i, red, filled, _ in redundancy_counts(rel, [fd])]


def keys(rel: Relation, fds: Sequence[FD]) -> list[int]:
    """Minimal left sides without two equal rows."""
    sides = sorted({lhs for lhs, _ in fds}, key=lambda m: (m.bit_count(), m))
    sizes = cardinalities(rel, sides)
    empty = [m for m in sides if not sizes[m][2]]
    return [m for m in empty if not any(k != m and is_subset(k, m) for k in empty)]
