"""Agree sets of row pairs: all of them, or those of sorted neighbours.

All pairs are compared while their number is small. Beyond that they are counted: the pairs that agree on at least X are those within the classes of X, and inclusion and exclusion
over the attribute sets leaves the pairs that agree on X and nothing else. That is exact, and its work grows with the rows, not with their pairs.
"""

from __future__ import annotations

from collections.abc import Iterable
from dataclasses import dataclass

from pyspark.sql import DataFrame, Window
from pyspark.sql import functions as F

from fdscope.functions.attrset import agreement, bits, code, is_mask, row_mask, word_names
from fdscope.plans.partition import batches, exploded
from fdscope.plans.relation import RID, Relation

#: Rows up to which all pairs are compared without asking.
MAX_PAIR_ROWS = 20_000
#: Attributes up to which the pairs of more rows are counted, over all attribute sets at most.
COUNTED_ATTRIBUTES = 16
#: Rows that neighbour sampling looks at.
SAMPLE_ROWS = 100_000
#: Rows of one class that are sorted together while sampling; larger classes are split by row id.
CLASS_ROWS = 20_000


#: Blocks of rows for comparing all pairs: each pair of blocks is a group of its own, so that work is even whatever the values.
PAIR_BLOCKS = 24


def pair_masks(rel: Relation) -> DataFrame:
    """mask, pairs: agree masks of all pairs of rows, with the number of pairs. Rows are dealt into blocks, and every pair of rows meets in the one pair of blocks they are of."""
    own = F.pmod(F.xxhash64(RID), F.lit(PAIR_BLOCKS)).cast("int")
    rows = rel.df.select(RID, F.struct(*rel.codes).alias("row"), own.alias("own")).withColumn("other", F.explode(F.array(*(F.lit(b) for b in range(PAIR_BLOCKS)))))
    key = lambda low, high: F.col(low) * PAIR_BLOCKS + F.col(high)
    a = rows.where("own <= other").select(key("own", "other").alias("met"), F.col(RID).alias("ra"), F.col("row").alias("a"), "own", "other")
    b = rows.where("other <= own").select(key("other", "own").alias("met"), F.col(RID).alias("rb"), F.col("row").alias("b"))
    pairs = a.hint("shuffle_hash").join(b, "met").where("own < other OR ra < rb")
    masks = word_names("mask", rel.n)
    return pairs.select(*agreement("a", "b", rel.n)).groupBy(*masks).agg(F.count(F.lit(1)).alias("pairs"))


def _pairs_within(rel: Relation, masks: list[int]) -> dict[int, int]:
    """mask -> pairs of rows that agree on it, of sets of one size; classes are told apart by their values. Sets without such a pair are left out."""
    found: dict[int, int] = {}
    for batch in batches(masks):
        keys = [f"k{j}" for j in range(batch[0].bit_count())]
        structs = [", ".join([f"{gid} AS gid", *(f"{code(i)} AS {k}" for i, k in zip(bits(mask), keys, strict=True))]) for gid, mask in enumerate(batch)]
        classes = exploded(rel.df, structs).groupBy("gid", *keys).agg(F.count(F.lit(1)).alias("cnt")).where("cnt >= 2")
        found |= {batch[r["gid"]]: r["pairs"] for r in classes.groupBy("gid").agg(F.expr("sum(cnt * (cnt - 1) div 2)").alias("pairs")).collect()}  # a row per set
    return found


def counted_masks(rel: Relation) -> dict[int, int]:
    """mask -> pairs of rows that agree on it and on nothing else, masks without pairs left out. A set is counted only if all sets one attribute smaller hold pairs."""
    within = {0: rel.n_rows * (rel.n_rows - 1) // 2}
    level = [1 << i for i in range(rel.n)]
    while level:
        held = _pairs_within(rel, level)
        within |= held
        grown = {m | 1 << i for m in held for i in range(m.bit_length(), rel.n)}
        level = sorted(m for m in grown if all(m & ~(1 << i) in held for i in bits(m)))
    exactly = dict(within)
    for i in range(rel.n):  # sets absent hold no pair, nor do the larger ones
        for m in exactly:
            if not m >> i & 1:
                exactly[m] -= exactly.get(m | 1 << i, 0)
    return {m: pairs for m, pairs in sorted(exactly.items()) if pairs}


def agree_sets(rel: Relation, max_rows: int | None = None) -> DataFrame:
    """All agree masks with their pairs, mask 0 included. Full masks (repeated rows) are left out.

    Beyond MAX_PAIR_ROWS the pairs are counted, if there are few enough attributes. max_rows: compare the pairs of so many rows, whatever the attributes, and none of more.
    """
    if max_rows is None and rel.n_rows > MAX_PAIR_ROWS and rel.n <= COUNTED_ATTRIBUTES:
        rows = [(m, pairs) for m, pairs in counted_masks(rel).items() if m != rel.full]
        return rel.df.sparkSession.createDataFrame(rows, "mask long, pairs long")
    max_rows = MAX_PAIR_ROWS if max_rows is None else max_rows
    if rel.n_rows > max_rows:
        raise ValueError(f"{rel.n_rows} rows make {rel.n_rows * (rel.n_rows - 1) // 2} pairs; raise max_rows to compare them all")
    return pair_masks(rel).where(~is_mask("mask", rel.full, rel.n))


@dataclass
class Sample:
    masks: set[int]
    pairs: int


def neighbour_pairs(rel: Relation, window: int = 1, columns: Iterable[int] | None = None, max_rows: int = SAMPLE_ROWS, class_rows: int = CLASS_ROWS) -> DataFrame:
    """attribute, mask (several words for wide relations): agree masks of rows of one class of an attribute that are `window` apart when sorted by all codes.

    It samples by design: relations beyond max_rows give a hash sample of rows, and classes beyond class_rows are split by row id.
    """
    df = rel.df
    if rel.n_rows > max_rows:
        df = df.where(F.pmod(F.xxhash64(RID), F.lit(1 << 20)) < F.lit(max(1, int((1 << 20) * max_rows / rel.n_rows))))
    columns = list(range(rel.n)) if columns is None else list(columns)
    salts = max(1, -(-min(rel.n_rows, max_rows) // class_rows))
    keys = F.array(*(F.struct(F.lit(i).alias("i"), F.col(code(i)).alias("v")) for i in columns))
    rows = df.select(*rel.codes, F.pmod(F.xxhash64(RID), F.lit(salts)).alias("salt"), RID, F.explode(keys).alias("k"))
    w = Window.partitionBy("k.i", "k.v", "salt").orderBy(*rel.codes, RID)
    row = F.struct(*rel.codes)
    paired = rows.select(F.col("k.i").alias("attribute"), row.alias("a"), F.lag(row, window).over(w).alias("b")).where("b is not null")
    return paired.select("attribute", *agreement("a", "b", rel.n))


def neighbour_samples(rel: Relation, window: int = 1, columns: Iterable[int] | None = None, max_rows: int = SAMPLE_ROWS) -> dict[int, Sample]:
    """Per attribute the distinct masks of its neighbour pairs, and how many pairs were compared."""
    asked = list(range(rel.n)) if columns is None else list(columns)
    out = {a: Sample(set(), 0) for a in asked}
    if rel.n_rows < 2 or not asked:
        return out
    counted = neighbour_pairs(rel, window, asked, max_rows).groupBy("attribute", *word_names("mask", rel.n)).agg(F.count(F.lit(1)).alias("pairs"))
    for r in counted.collect():  # distinct masks of a bounded sample
        sample = out[r["attribute"]]
        sample.pairs += r["pairs"]
        sample.masks.add(row_mask(r, "mask", rel.n))
        sample.masks.discard(rel.full)
    return out


def neighbour_sample(rel: Relation, window: int = 1, columns: Iterable[int] | None = None, max_rows: int = SAMPLE_ROWS) -> Sample:
    """Distinct masks of neighbour pairs of all these attributes, and how many pairs were compared."""
    per = neighbour_samples(rel, window, columns, max_rows).values()
    return Sample(set().union(*(s.masks for s in per)), sum(s.pairs for s in per))


def maximal_masks(masks: DataFrame, n: int) -> DataFrame:
    """attribute, mask: per attribute the masks without it that no larger mask without it contains."""
    per = masks.select("mask", F.explode(F.array(*(F.lit(i) for i in range(n)))).alias("attribute")).where(F.col("mask").bitwiseAND(F.call_function("shiftleft", F.lit(1).cast("long"), F.col("attribute"))) == 0)
    large = per.select(F.col("attribute").alias("a2"), F.col("mask").alias("m2"))
    inside = (F.col("attribute") == F.col("a2")) & (F.col("mask") != F.col("m2")) & (F.col("mask").bitwiseAND(F.col("m2")) == F.col("mask"))
    return per.distinct().join(large.distinct(), inside, "left_anti")
