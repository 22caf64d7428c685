"""Stripped partitions and packed groupings.

A packed grouping answers many attribute sets in one job: each row is exploded into one key per set, partial aggregation
shrinks that before the shuffle, and a second, tiny aggregation reduces classes to figures per set. The key of up to two attributes is their codes; that of more
is 128 bits, two independent sums of hashes of the single codes. Keys have one width whatever the sets, and adding up hashes that are made once a row
is cheap. Discovery uses such hashes as a sieve only (see `validate`); statistics take 128 bits for the values.

An anchor is the part of a relation that survives stripping on some set, hash-partitioned on that set and persisted; groupings on any larger
set keep all columns of the anchor's set in their keys, so they need no exchange.
"""

from __future__ import annotations

from collections.abc import Iterable, Iterator, Sequence

from pyspark import StorageLevel
from pyspark.sql import DataFrame, Window
from pyspark.sql import functions as F

from fdscope.functions.attrset import bits, code
from fdscope.plans.relation import RID, Relation

#: Attribute sets in one packed job.
BATCH = 64


def batches(items: Sequence, size: int = BATCH) -> Iterator[Sequence]:
    for at in range(0, len(items), size):
        yield items[at : at + size]


def with_hashes(df: DataFrame, attributes: Iterable[int], which: str = "h") -> DataFrame:
    """One hash column per attribute, `_h{i}`; `which` h or g: two independent families."""
    return df.selectExpr("*", *(f"xxhash64('{which}{i}', {code(i)}) AS _{which}{i}" for i in attributes))


def combined(mask: int, which: str = "h") -> str:
    """The hash of an attribute set, from those of its attributes. Keys are SQL text: a batch has thousands of terms, and one call makes them all."""
    return " ^ ".join(f"_{which}{i}" for i in bits(mask)) or "0L"


def set_key(mask: int) -> tuple[str, str]:
    """Two bigints that tell the classes of a set apart."""
    own = list(bits(mask))
    if len(own) <= 2:
        return code(own[0]) if own else "0L", code(own[1]) if len(own) == 2 else "0L"
    return combined(mask), combined(mask, "g")


def exploded(df: DataFrame, structs: Sequence[str], carry: Iterable[str] = ()) -> DataFrame:
    """Each row once per struct (the text of its fields): the columns of `carry` and the fields."""
    carry = list(carry)
    return df.selectExpr(*carry, f"explode(array({', '.join(f'struct({s})' for s in structs)})) AS _k").select(*carry, "_k.*")


def keyed(df: DataFrame, masks: Sequence[int], carry: Iterable[str] = (), extra: dict[str, Sequence[str]] | None = None) -> DataFrame:
    """Rows exploded by set: the columns of `carry`, gid, a, b (the key), and per set those of `extra`."""
    wide = sorted({i for m in masks if m.bit_count() > 2 for i in bits(m)})
    structs = []
    for gid, mask in enumerate(masks):
        a, b = set_key(mask)
        structs.append(", ".join([f"{gid} AS gid, {a} AS a, {b} AS b", *(f"{v[gid]} AS {k}" for k, v in (extra or {}).items())]))
    return exploded(with_hashes(with_hashes(df, wide), wide, "g"), structs, carry)


def class_sizes(rel: Relation, masks: Sequence[int]) -> DataFrame:
    """gid, a, b, cnt: the classes of each set, singletons included."""
    return keyed(rel.df, masks).groupBy("gid", "a", "b").agg(F.count(F.lit(1)).alias("cnt"))


def stats(rel: Relation, masks: Sequence[int]) -> DataFrame:
    """lhs_mask, ndv, classes (of two rows or more), size (rows in those), largest (rows in the largest). Sets must fit in one mask column."""
    out = None
    for batch in batches(list(masks)):
        lookup = F.element_at(F.array(*(F.lit(m).cast("long") for m in batch)), F.col("gid") + 1)
        part = _figures(rel, batch).select(lookup.alias("lhs_mask"), "ndv", "classes", "size", "largest")
        out = part if out is None else out.unionByName(part)
    return out


def _figures(rel: Relation, masks: Sequence[int]) -> DataFrame:
    big = F.col("cnt") >= 2
    size = F.coalesce(F.sum(F.when(big, F.col("cnt"))), F.lit(0)).cast("long").alias("size")
    return class_sizes(rel, masks).groupBy("gid").agg(F.count(F.lit(1)).alias("ndv"), F.count_if(big).alias("classes"), size, F.max("cnt").alias("largest"))


def cardinalities(rel: Relation, masks: Sequence[int]) -> dict[int, tuple[int, int, int, int]]:
    """mask -> (ndv, classes, size, largest), on the driver: one entry per set asked."""
    found = {m: (0, 0, 0, 0) for m in masks}
    asked = [m for m in masks if m]
    if 0 in found:
        n = rel.n_rows
        found[0] = (min(n, 1), int(n >= 2), n if n >= 2 else 0, n)
    if rel.n_rows:
        for batch in batches(asked):
            found |= {batch[r["gid"]]: (r["ndv"], r["classes"], r["size"], r["largest"]) for r in _figures(rel, batch).collect()}
    return found


def stripped(rel: Relation, mask: int) -> DataFrame:
    """_rid, cls: the rows in classes of two or more, and a class number (its least row id)."""
    if not mask:
        return rel.df.select(RID, F.lit(0).cast("long").alias("cls")).where(F.lit(rel.n_rows >= 2))
    keys = [code(i) for i in bits(mask)]
    classes = rel.df.groupBy(*keys).agg(F.count(F.lit(1)).alias("cnt"), F.min(RID).alias("cls")).where("cnt >= 2").select(*keys, "cls")
    return rel.df.select(RID, *keys).join(classes, keys).select(RID, "cls")


def product(left: DataFrame, right: DataFrame) -> DataFrame:
    """The partition of the union of two sets, from their stripped partitions (_rid, cls): intersect the classes, strip again."""
    both = left.withColumnRenamed("cls", "a").join(right.withColumnRenamed("cls", "b"), RID)
    w = Window.partitionBy("a", "b")
    counted = both.select(RID, F.count(F.lit(1)).over(w).alias("cnt"), F.min(RID).over(w).alias("cls"))
    return counted.where("cnt >= 2").select(RID, "cls")


def refine(rows: DataFrame, have: int, attribute: int) -> DataFrame:
    """Rows stripped on `have`, stripped on `have` and one attribute more. Rows hash-partitioned within `have` stay where they are."""
    w = Window.partitionBy(*(code(i) for i in bits(have | 1 << attribute)))
    return rows.withColumn("_cnt", F.count(F.lit(1)).over(w)).where("_cnt >= 2").drop("_cnt")


def anchor(rel: Relation, mask: int, base: DataFrame | None = None, have: int = 0) -> DataFrame:
    """Rows stripped on `mask`, partitioned by it and persisted; from `base`, an anchor on the subset `have`, where given."""
    columns = [RID, *rel.codes, *rel.null_words]
    keys = [code(i) for i in bits(mask)]
    if base is None:
        rows, have = rel.df.select(*columns).repartition(*keys), 0
        rows = refine(rows, mask & (mask - 1), (mask & -mask).bit_length() - 1)
    else:
        rows = base
        for i in bits(mask & ~have):
            rows, have = refine(rows, have, i), have | 1 << i
    return rows.persist(StorageLevel.MEMORY_AND_DISK)
