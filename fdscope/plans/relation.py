"""Encoded relations: every attribute as a bigint code, equal codes for equal values.

Most types have an injective image in bigint and need no shuffle: integers, dates, timestamps and booleans are shifted; doubles go through
the 64-bit finaliser of xxhash64, which is a bijection on eight bytes; strings of at most seven bytes are read as numbers with a leading one.
Longer strings, wide decimals, arrays and structs are coded by 62 bits of a hash that has been checked to be injective on the values that occur: one
aggregation over their distinct values, of all such columns together, looks for two values of one code, and another seed is tried if there are any.
Where no seed will do, and for mode 'dense', a dictionary is made: the distinct values, sorted by range partitions and numbered, joined back.

Null semantics: with 'eq' all nulls of a column share code 0; with 'neq' each null gets a negative code of its own row, so that it matches nothing.
The encoded rows are written once (row ids must not change on recomputation) and read back as a columnar table.
"""

from __future__ import annotations

import tempfile
import uuid
from collections.abc import Sequence
from dataclasses import dataclass, field

from pyspark.sql import Column, DataFrame, SparkSession
from pyspark.sql import functions as F
from pyspark.sql import types as T

from fdscope.functions.attrset import code, has_bit, mask_columns, word_names

RID, NULLS = "_rid", "_nulls"
#: Longest string that is its own number: seven bytes and a leading one are 15 hexadecimal digits.
SHORT_STRING = 7
#: Bytes from which on a value is told apart by its SHA-256 while codes are checked, so that long texts aren't shuffled.
LONG_VALUE = 64
#: Rows from which on an input of fewer partitions than cores is spread.
SPREAD_FROM = 20_000
#: Hash seeds that are tried before a dictionary is made.
SEEDS = (11, 12, 13)


def work_dir(spark: SparkSession) -> str:
    """The folder all executors share (spark.checkpoint.dir); one of our own where that is unset and the master is local, as in tests."""
    configured = spark.conf.get("spark.checkpoint.dir", None)
    if not configured:
        held = spark.sparkContext._jsc.sc().getCheckpointDir()
        if not held.isDefined():
            if not spark.sparkContext.master.startswith("local"):
                raise RuntimeError("spark.checkpoint.dir must name a folder that all executors share")
            spark.sparkContext.setCheckpointDir(tempfile.mkdtemp(prefix="fdscope-"))
            held = spark.sparkContext._jsc.sc().getCheckpointDir()
        configured = held.get()
    return configured.rstrip("/")


def written(df: DataFrame, label: str) -> DataFrame:
    """The rows as a table in the shared folder."""
    path = f"{work_dir(df.sparkSession)}/{label}-{uuid.uuid4().hex}"
    df.write.parquet(path)
    return df.sparkSession.read.schema(df.schema).parquet(path)


@dataclass
class Relation:
    """df: _rid, c0 .. c{n-1}, _nulls (and _nulls_1 .. beyond WORD attributes); names: the attributes in order; once they were counted, values: how many each has,
    and singles: the figures (ndv, classes, size, largest) of each set of one attribute."""

    df: DataFrame
    names: list[str]
    null_policy: str = "eq"
    n_rows: int = 0
    kinds: list[str] = field(default_factory=list)
    values: list[int] | None = None
    singles: dict[int, tuple[int, int, int, int]] | None = None

    @property
    def n(self) -> int:
        return len(self.names)

    @property
    def full(self) -> int:
        return (1 << self.n) - 1

    @property
    def codes(self) -> list[str]:
        return [code(i) for i in range(self.n)]

    @property
    def null_words(self) -> list[str]:
        return word_names(NULLS, self.n)


def _canonical(df: DataFrame, include: Sequence[str] | None) -> DataFrame:
    """The profiled columns; maps become sorted entries, so that they can be compared."""
    columns = []
    for f in df.select(*(f"`{c}`" for c in include or df.columns)).schema.fields:
        c = F.col(f"`{f.name}`")
        if isinstance(f.dataType, T.MapType):
            c = F.array_sort(F.map_entries(c))
        columns.append(c.alias(f.name))
    return df.select(*columns)


def _kind(t: T.DataType) -> str:
    if isinstance(t, (T.ByteType, T.ShortType, T.IntegerType, T.LongType, T.BooleanType, T.DateType, T.TimestampType, T.TimestampNTZType)):
        return "integral"
    if isinstance(t, (T.FloatType, T.DoubleType)):
        return "floating"
    if isinstance(t, T.DecimalType) and t.precision <= 18:
        return "integral"
    return "string" if isinstance(t, T.StringType) else "other"


def _as_long(c: Column, t: T.DataType) -> Column:
    if isinstance(t, T.BooleanType):
        return c.cast("int").cast("long")
    if isinstance(t, T.DateType):
        return F.unix_date(c).cast("long")
    if isinstance(t, T.TimestampType):
        return F.unix_micros(c)
    if isinstance(t, T.TimestampNTZType):  # from its parts, which no session zone moves
        seconds = F.unix_date(F.to_date(c)).cast("long") * 86_400 + F.hour(c) * 3_600 + F.minute(c) * 60
        return seconds * 1_000_000 + (F.date_part(F.lit("SECOND"), c) * 1_000_000).cast("long")
    if isinstance(t, T.DecimalType):
        return (c * F.lit(10**t.scale)).cast("long")
    return c.cast("long")


def dictionary(values: DataFrame, column: str) -> DataFrame:
    """value, code: the distinct non-null values numbered 1..k in their order.

    Numbers come from range partitions sorted by value and the sizes of the partitions before; no single task sees all values.
    """
    spark = values.sparkSession
    distinct = values.select(F.col(column).alias("value")).where("value is not null").distinct()
    ranked = distinct.repartitionByRange("value").sortWithinPartitions("value").withColumn("_m", F.monotonically_increasing_id())
    ranked = written(ranked, "dictionary")
    part = F.shiftright("_m", 33)
    sizes = sorted((r["p"], r["n"]) for r in ranked.groupBy(part.alias("p")).agg(F.count(F.lit(1)).alias("n")).collect())  # partitions, not rows
    before, running = [], 0
    for p, n in sizes:
        before.append((p, running))
        running += n
    offsets = spark.createDataFrame(before or [(0, 0)], "p long, before long")
    numbered = ranked.join(F.broadcast(offsets), part == F.col("p"))
    return numbered.select("value", (F.col("before") + F.col("_m").bitwiseAND(F.lit((1 << 33) - 1)) + 1).alias("code"))


def hashed_code(c: Column, seed: int) -> Column:
    """1 .. 2**62: never null's code, never a private one."""
    return F.xxhash64(F.lit(seed), c).bitwiseAND(F.lit((1 << 62) - 1).cast("long")) + 1


def _identity(c: Column, kind: str) -> Column:
    """Text that stands for a value among values of its column."""
    plain = c if kind == "string" else F.to_json(F.struct(c.alias("v")))
    return F.when(F.octet_length(plain) <= LONG_VALUE, plain).otherwise(F.sha2(plain.cast("binary"), 256))


def injective_seeds(plain: DataFrame, columns: dict[str, str]) -> dict[str, int | None]:
    """Per column (name -> kind) a seed under which no two of its values share a code, or None."""
    chosen: dict[str, int | None] = dict.fromkeys(columns)
    for seed in SEEDS:
        left = [c for c, s in chosen.items() if s is None]
        if not left:
            break
        cells = F.array(*(F.struct(F.lit(c).alias("column"), hashed_code(F.col(c), seed).alias("code"), _identity(F.col(c), columns[c]).alias("value")) for c in left))
        values = plain.select(F.explode(cells).alias("k")).select("k.*").where("value is not null").distinct()
        shared = values.groupBy("column", "code").agg(F.count(F.lit(1)).alias("n")).where("n > 1").select("column").distinct().collect()  # names of columns
        bad = {r["column"] for r in shared}
        chosen |= {c: seed for c in left if c not in bad}
    return chosen


def _derived(df: DataFrame) -> bool:
    """Does making the rows take more than a scan?"""
    plan = df._jdf.queryExecution().optimizedPlan().toString()
    return any(f"{operator} " in plan or f"{operator}\n" in plan for operator in ("Join", "Aggregate", "Sort", "Window", "Generate"))


def encode(df: DataFrame, null_policy: str = "eq", mode: str = "auto", include: Sequence[str] | None = None, dedupe: bool = False) -> Relation:
    """mode 'auto': injective images where there are any; 'dense': 1..k for every column. Rows that take joins, sorts or aggregations to make are made once."""
    if null_policy not in ("eq", "neq"):
        raise ValueError(f"null_policy: {null_policy}")
    rows = _canonical(df, include)
    if dedupe:
        rows = rows.distinct()
    names, types = rows.columns, [f.dataType for f in rows.schema.fields]
    plain = rows.toDF(*(f"v{i}" for i in range(len(names))))
    if _derived(plain):
        plain = written(plain, "derived")
    kinds = [_kind(t) for t in types]
    asked = [F.count(F.lit(1)).alias("n")]
    for i, (t, k) in enumerate(zip(types, kinds, strict=True)):
        v = F.col(f"v{i}")
        if k == "integral":
            asked += [F.min(_as_long(v, t)).alias(f"min{i}"), F.max(_as_long(v, t)).alias(f"max{i}")]
        elif k == "string":
            asked.append(F.max(F.octet_length(v)).alias(f"max{i}"))
    known = plain.agg(*asked).first()
    images: dict[int, Column] = {}
    to_hash: dict[str, str] = {}
    for i, (t, k) in enumerate(zip(types, kinds, strict=True)):
        v = F.col(f"v{i}")
        if mode != "auto":
            continue
        if k == "integral" and (known[f"min{i}"] is None or -(1 << 62) < known[f"min{i}"] and known[f"max{i}"] - known[f"min{i}"] < (1 << 62)):
            images[i] = _as_long(v, t) - F.lit(known[f"min{i}"] or 0) + 1
        elif k == "floating" and null_policy == "eq":
            images[i] = F.xxhash64(v.cast("double"))  # a bijection, but for the one value whose image is null's 0
        elif k == "string" and (known[f"max{i}"] or 0) <= SHORT_STRING:
            images[i] = F.conv(F.concat(F.lit("1"), F.hex(v)), 16, 10).cast("long")
        else:
            to_hash[f"v{i}"] = k
    seeds = injective_seeds(plain, to_hash)
    numbered = plain.withColumn(RID, F.monotonically_increasing_id())
    private = F.lit(0).cast("long") if null_policy == "eq" else -(F.col(RID) + 1)
    codes, chosen = [], []
    for i in range(len(names)):
        v, image, how = F.col(f"v{i}"), images.get(i), "native"
        if image is None and seeds.get(f"v{i}") is not None:
            image, how = hashed_code(v, seeds[f"v{i}"]), "hashed"
        if image is None:
            codes_of = dictionary(plain, f"v{i}").toDF(f"value{i}", f"code{i}")
            numbered = numbered.join(codes_of, F.col(f"v{i}") == F.col(f"value{i}"), "left")
            image, how = F.col(f"code{i}"), "dense"
        chosen.append(how)
        codes.append(F.when(v.isNull(), private).otherwise(image).alias(code(i)))
    nulls = mask_columns(NULLS, [F.col(f"v{i}").isNull() for i in range(len(names))])
    coded = numbered.select(RID, *codes, *nulls)
    tasks = df.sparkSession.sparkContext.defaultParallelism
    if known["n"] >= SPREAD_FROM and coded.rdd.getNumPartitions() < tasks:
        coded = coded.repartition(tasks)  # an input of few files would leave most cores idle in every later job
    out = written(coded, "relation")
    return Relation(out, list(names), null_policy, known["n"], chosen)


def fragment(rel: Relation, columns: Sequence[str] | None = None, rows: Column | None = None) -> Relation:
    """A column or row fragment of an encoded relation, without encoding anew."""
    keep = [rel.names.index(c) for c in columns] if columns else list(range(rel.n))
    df = rel.df.where(rows) if rows is not None else rel.df
    nulls = mask_columns(NULLS, [has_bit(NULLS, old) for old in keep])
    out = df.select(RID, *(F.col(code(old)).alias(code(new)) for new, old in enumerate(keep)), *nulls)
    return Relation(out, [rel.names[i] for i in keep], rel.null_policy, rel.n_rows if rows is None else out.count(), [rel.kinds[i] for i in keep])


def incompleteness(df: DataFrame) -> DataFrame:
    """incomplete_rows, incomplete_columns, null_values of a table."""
    flags = [F.col(f"`{c}`").isNull() for c in df.columns]
    n = sum((f.cast("int") for f in flags), F.lit(0))
    per = [F.max(f.cast("int")).alias(f"_{i}") for i, f in enumerate(flags)]
    row = df.agg(F.count_if(n > 0).alias("incomplete_rows"), F.coalesce(F.sum(n), F.lit(0)).cast("long").alias("null_values"), *per)
    columns = sum((F.coalesce(F.col(f"_{i}"), F.lit(0)) for i in range(len(flags))), F.lit(0)).cast("long")
    return row.select("incomplete_rows", columns.alias("incomplete_columns"), "null_values")
