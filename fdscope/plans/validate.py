"""Validation of candidates, many at a time, in two jobs.

The sieve: rows are dealt out as (candidate, 64-bit hash of its left side) with their right-side codes, and per hash the least and greatest code of each right-side attribute
are taken. That is a narrow key with a narrow value, combined before the shuffle. Rows of one class share the hash, so a candidate without a hash that
holds two right-side codes is valid, exactly. The others are suspects: a hash may hold several classes.

The proof: a bounded number of suspect hashes per candidate and violated attribute goes back to the rows, classes of some size first. As far as their rows are few
(the sieve has counted them) one scan brings them to the driver; if a single class is too large for that, the comparison is a job of its own. What two rows of one left side
agree on is the agree set of a real pair. Pairs that agree on the left side and not on the right are the refutation, and their agree sets are the
non-FDs that induction goes on with. Should chance collisions leave an attribute unproven, the candidate is grouped by its values instead.

`rows` may be an anchor: rows stripped and hash-partitioned on a subset of every left side; the sieve then needs no exchange but that of its few figures.
"""
from __future__ import annotations

from collections.abc import Sequence
from dataclasses import dataclass, field
from functools import reduce
from itertools import combinations, pairwise

from pyspark.sql import Column, DataFrame, SparkSession, Window
from pyspark.sql import functions as F

from fdscope.functions.attrset import bits, code, mask_columns, row_mask, word_names, words_of
from fdscope.plans import classes
from fdscope.plans.partition import BATCH, batches, combined, exploded, with_hashes
from fdscope.plans.relation import RID, Relation


@dataclass
class Verdict:
    lhs: int
    rhs: int
    invalid: int
    witnesses: list[int] = field(default_factory=list)


#: Suspects per candidate and violated attribute, those of them that a job of its own compares, and agree sets returned per candidate and set of refuted attributes.
SUSPECTS, FEW_SUSPECTS, WITNESSES = 48, 8, 32
#: Size from which on a larger class is no better a suspect, and largest class whose rows are all compared with each other.
MIDDLING, ALL_PAIRS = 64, 16
#: Rows of suspects that the driver takes for one batch.
PROOF_ROWS = 20_000
#: Rows times candidates from which on a sixteenth of the classes is tried first.
STAGED_FROM, STAGE = 2_000_000, 16
#: Shares of the rows on which candidates are tried before that, each if it holds so many rows, and the values from which on a share is made of whole classes of an attribute.
SHARES, SHARE_ROWS, SHARE_VALUES = (128, 16), 30_000, 10_000
#: Rows times candidates of one sieve over all rows: they bound what a job shuffles. Jobs of so many ask for their shuffles to be dropped when they end.
SIEVE_ROWS, DROP_FROM = 150_000_000, 20_000_000


def candidates(rel: Relation, pairs: Sequence[tuple[int, int]], rows: DataFrame | None = None, fixed: int = 0) -> list[Verdict]:
    """Verdicts of (left side, right side) pairs, in their order. rows, fixed: an anchor and its set, contained in every left side."""
    out: dict[int, Verdict] = {}
    asked = range(len(pairs))
    if rel.singles and rel.n_rows >= classes.DEALT_FROM:
        out, asked = _on_classes(rel, pairs, rows, fixed)
    narrow_first = sorted(asked, key=lambda at: pairs[at][1].bit_count())  # values of a batch have one width
    for batch in batches(narrow_first, max(1, min(BATCH, SIEVE_ROWS // max(1, rel.n_rows)))):
        for at, v in zip(batch, _batch(rel, [pairs[at] for at in batch], rel.df if rows is None else rows, fixed), strict=True):
            out[at] = v
        if rel.n_rows * len(batch) >= DROP_FROM:
            drop_shuffles(rel.df.sparkSession)
    return [out[at] for at in range(len(pairs))]


def _on_classes(rel: Relation, pairs: Sequence[tuple[int, int]], rows: DataFrame | None, fixed: int) -> tuple[dict[int, Verdict], list[int]]:
    """Verdicts of the candidates whose classes fit in tasks, and the places of the others."""
    listed = [(at, lhs, rhs) for at, (lhs, rhs) in enumerate(pairs)]
    if rows is not None:
        if not any(classes.deals(rel, a) for a in bits(fixed)):
            return {}, [at for at, _, _ in listed]
        return dict(zip(range(len(pairs)), _refuted(pairs, classes.refuted(rel, rows, [("", listed)], in_place=True)), strict=True)), []
    groups, rest = classes.grouped(rel, listed)
    met: list[tuple[int, int]] = []
    for some in classes.jobs(rel, groups):
        met += classes.refuted(rel, rel.df, [(code(a), members) for a, members in some])
        if rel.n_rows * len(some) >= DROP_FROM:
            drop_shuffles(rel.df.sparkSession)
    verdicts = _refuted(pairs, met)
    return {at: verdicts[at] for _, members in groups for at, _, _ in members}, [at for at, _, _ in rest]


def _refuted(pairs: Sequence[tuple[int, int]], met: Sequence[tuple[int, int]]) -> list[Verdict]:
    """Verdicts from agree sets that refute, the largest first; at most WITNESSES of them stay for each set of refuted attributes."""
    out, taken = [Verdict(lhs, rhs, 0) for lhs, rhs in pairs], {}
    for at, mask in met:
        killed = (at, pairs[at][1] & ~mask)
        taken[killed] = taken.get(killed, 0) + 1
        out[at].invalid |= killed[1]
        if taken[killed] <= WITNESSES:
            out[at].witnesses.append(mask)
    for v in out:
        v.witnesses.sort()
    return out


def drop_shuffles(spark: SparkSession) -> None:
    """Spark deletes the files of a shuffle when the driver's JVM collects its plan, which by itself may be after many jobs."""
    spark.sparkContext._jvm.System.gc()


def _sieved(rows: DataFrame, pairs: Sequence[tuple[int, int]], carry: Sequence[str] = (), only: Sequence[int] | None = None) -> DataFrame:
    """carry, gid, h, y0 ..: each row once per candidate (those of `only`), under the hash of its left side."""
    chosen = range(len(pairs)) if only is None else only
    width = max(pairs[g][1].bit_count() for g in chosen)
    structs = []
    for g in chosen:
        lhs, rhs = pairs[g]
        ys = [code(i) for i in bits(rhs)]
        ys += ["0L"] * (width - len(ys))
        structs.append(f"{g} AS gid, {combined(lhs)} AS h, " + ", ".join(f"{y} AS y{j}" for j, y in enumerate(ys)))
    used = sorted({i for g in chosen for i in bits(pairs[g][0])})
    return exploded(with_hashes(rows, used), structs, carry)


def verdict_plan(rel: Relation, pairs: Sequence[tuple[int, int]], rows: DataFrame, fixed: int = 0, sample: int = 1) -> DataFrame:
    """gid, j (a place in the candidate's right side), cnt, h: suspects, at most SUSPECTS for each violated attribute and at least one."""
    width = max(rhs.bit_count() for _, rhs in pairs)
    keys = [code(i) for i in bits(fixed)]
    dealt = _sieved(rows, pairs, keys)
    if sample > 1:
        dealt = dealt.where(F.pmod("h", F.lit(sample)) == 0)
    ys = range(width)
    per_hash = dealt.groupBy(*keys, "gid", "h").agg(F.count(F.lit(1)).alias("cnt"), *(f(f"y{j}").alias(f"{f.__name__}{j}") for j in ys for f in (F.min, F.max)))
    differs = reduce(lambda a, b: a | b, (F.col(f"min{j}") != F.col(f"max{j}") for j in ys))
    places = F.lit(0) if width == 1 else F.explode(F.array_compact(F.array(*(F.when(F.col(f"min{j}") != F.col(f"max{j}"), F.lit(j)) for j in ys))))
    violated = per_hash.where(differs).select("gid", places.alias("j"), "cnt", "h")
    rank = F.row_number().over(Window.partitionBy("gid", "j").orderBy(F.least("cnt", F.lit(MIDDLING)).desc(), "cnt", "h"))
    return violated.withColumn("rank", rank).where(F.col("rank") <= SUSPECTS)


def _batch(rel: Relation, pairs: Sequence[tuple[int, int]], rows: DataFrame, fixed: int, sample: int = 1) -> list[Verdict]:
    out = [Verdict(lhs, rhs, 0) for lhs, rhs in pairs]
    suspects = verdict_plan(rel, pairs, rows, fixed, sample).collect()  # SUSPECTS rows per candidate and attribute at most
    if not suspects:
        return out
    violated: dict[int, int] = {}
    for r in suspects:
        violated[r["gid"]] = violated.get(r["gid"], 0) | 1 << list(bits(pairs[r["gid"]][1]))[r["j"]]
    suspects.sort(key=lambda r: (r["rank"], r["cnt"], r["gid"], r["j"], r["h"]))
    chosen: dict[int, set[int]] = {}
    budget = PROOF_ROWS
    for r in suspects:
        if r["rank"] == 1 or r["cnt"] <= budget:
            budget -= r["cnt"]
            chosen.setdefault(r["gid"], set()).add(r["h"])
    if budget >= 0:
        proofs = _proofs_here(rel, pairs, rows, chosen)
    else:
        proofs = _proofs(rel, pairs, rows, {g: {r["h"] for r in suspects if r["gid"] == g and r["rank"] <= FEW_SUSPECTS} for g in violated})
    for gid, mask in proofs:
        out[gid].witnesses.append(mask)
        out[gid].invalid |= pairs[gid][1] & ~mask
    for gid, asked in violated.items():
        if open_ := asked & ~out[gid].invalid:
            for mask in _by_value(rel, pairs[gid][0], open_, rows):
                out[gid].witnesses.append(mask)
                out[gid].invalid |= pairs[gid][1] & ~mask
        out[gid].witnesses = sorted(set(out[gid].witnesses))
    return out


def _proofs_here(rel: Relation, pairs: Sequence[tuple[int, int]], rows: DataFrame, suspects: dict[int, set[int]]) -> list[tuple[int, int]]:
    """(candidate, agree set) of pairs that agree on its left side and differ on its right, from at most PROOF_ROWS rows (and chance collisions) that one scan brings to the driver."""
    hits = [f"CASE WHEN {combined(pairs[g][0])} IN ({', '.join(map(str, sorted(hs)))}) THEN struct({g} AS gid, {combined(pairs[g][0])} AS h) END" for g, hs in sorted(suspects.items())]
    used = sorted({i for g in suspects for i in bits(pairs[g][0])})
    met = with_hashes(rows, used).selectExpr(*rel.codes, f"explode(array_compact(array({', '.join(hits)}))) AS _k").select("_k.gid", "_k.h", *rel.codes).collect()
    alike: dict[tuple, list] = {}
    for gid, h, *row in sorted(map(tuple, met)):
        alike.setdefault((gid, h, *(row[i] for i in bits(pairs[gid][0]))), []).append(row)
    found: set[tuple[int, int]] = set()
    for (gid, *_), held in alike.items():
        for one, other in combinations(held, 2) if len(held) <= ALL_PAIRS else [*((held[0], row) for row in held[1:]), *pairwise(held)]:
            mask = sum(1 << i for i, (a, b) in enumerate(zip(one, other, strict=True)) if a == b)
            if pairs[gid][1] & ~mask:
                found.add((gid, mask))
    out, taken = [], {}
    for gid, mask in sorted(found, key=lambda x: (x[0], -x[1].bit_count(), x[1])):
        killed = (gid, pairs[gid][1] & ~mask)
        taken[killed] = taken.get(killed, 0) + 1
        if taken[killed] <= WITNESSES:
            out.append((gid, mask))
    return out


def _proofs(rel: Relation, pairs: Sequence[tuple[int, int]], rows: DataFrame, suspects: dict[int, set[int]]) -> list[tuple[int, int]]:
    """The same by a job of its own: rows are compared with the first of their hash, so nothing grows with a class but the work."""
    spark, n = rel.df.sparkSession, rel.n
    lhs, rhs = word_names("lhs", n), word_names("rhs", n)
    listed = [(g, h, *words_of(pairs[g][0], n), *words_of(pairs[g][1], n)) for g, hs in suspects.items() for h in hs]
    # at most FEW_SUSPECTS per candidate of a batch and attribute
    asked = F.broadcast(spark.createDataFrame(listed, "gid int, h long, " + ", ".join(f"{c} long" for c in (*lhs, *rhs))))
    met = _sieved(rows, pairs, rel.codes, sorted(suspects)).select("gid", "h", *rel.codes).join(asked, ["gid", "h"])
    first = met.groupBy("gid", "h").agg(*(F.first(c).alias(f"f{c}") for c in rel.codes))
    both = met.join(F.broadcast(first), ["gid", "h"])
    agreed = both.select("gid", *lhs, *rhs, *mask_columns("mask", [F.col(c) == F.col(f"f{c}") for c in rel.codes]))
    masks = word_names("mask", n)
    inside = reduce(lambda a, b: a & b, (F.col(x).bitwiseAND(F.col(m)) == F.col(x) for x, m in zip(lhs, masks, strict=True)))
    killed = [F.col(y).bitwiseAND(F.bitwise_not(F.col(m))).alias(f"killed{w}") for w, (y, m) in enumerate(zip(rhs, masks, strict=True))]
    refuting = agreed.where(inside).select("gid", *masks, *killed)
    refuting = refuting.where(reduce(lambda a, b: a | b, (F.col(f"killed{w}") != 0 for w in range(len(masks))))).distinct()
    size = reduce(lambda a, b: a + b, (F.bit_count(m) for m in masks))
    w = Window.partitionBy("gid", *(f"killed{w}" for w in range(len(masks)))).orderBy(size.desc(), *masks)
    kept = refuting.withColumn("_r", F.row_number().over(w)).where(F.col("_r") <= WITNESSES)
    return [(r["gid"], row_mask(r, "mask", n)) for r in kept.select("gid", *masks).collect()]  # bounded by candidates and WITNESSES


def _by_value(rel: Relation, lhs: int, rhs: int, rows: DataFrame) -> list[int]:
    """Agree sets that refute, one for each violated attribute, from classes told apart by their values."""
    keys = [code(i) for i in bits(lhs)]
    out = []
    for a in bits(rhs):
        bad = rows.groupBy(*keys).agg(F.min(code(a)).alias("lo"), F.max(code(a)).alias("hi")).where("lo <> hi").limit(1)
        ends = rows.join(F.broadcast(bad), keys).groupBy((F.col(code(a)) == F.col("lo")).alias("low")).agg(*(F.first(c).alias(c) for c in rel.codes)).collect()  # two rows
        if len(ends) == 2:
            out.append(sum(1 << i for i, c in enumerate(rel.codes) if ends[0][c] == ends[1][c]))
    return out


def root(rel: Relation) -> Verdict:
    """The empty left side: constant attributes are valid, all others are refuted by the constants' mask."""
    if rel.n_rows < 2:
        return Verdict(0, rel.full, 0)
    r = rel.df.agg(*(F.min(c).alias(f"lo{c}") for c in rel.codes), *(F.max(c).alias(f"hi{c}") for c in rel.codes)).first()
    constant = sum(1 << i for i, c in enumerate(rel.codes) if r[f"lo{c}"] == r[f"hi{c}"])
    invalid = rel.full & ~constant
    return Verdict(0, rel.full, invalid, [constant] if invalid else [])


def _on_share(rel: Relation, pairs: Sequence[tuple[int, int]], base: DataFrame, fixed: int, share: int) -> list[Verdict]:
    """What one of `share` rows refutes, taken before the rows are dealt out: whole classes of the left side's attribute of the most values, or just rows if that has few, whose
    classes are large. Pairs of rows found there are real, so what they refute is final; the rest is open."""
    out = [Verdict(lhs, rhs, 0) for lhs, rhs in pairs]
    groups: dict[str, list[int]] = {}
    for at, (lhs, _) in enumerate(pairs):
        most = max(bits(lhs), key=lambda i: (rel.values[i], -i))
        groups.setdefault(code(most) if rel.values[most] >= SHARE_VALUES else RID, []).append(at)
    if rel.singles and rel.n_rows >= classes.DEALT_FROM and all(by == RID or classes.deals(rel, rel.codes.index(by)) for by in groups):
        return _refuted(pairs, classes.refuted(rel, base, [(by, [(at, *pairs[at]) for at in members]) for by, members in sorted(groups.items())], share))
    for by, members in sorted(groups.items()):
        some = base.where(F.pmod(F.xxhash64(F.lit("share"), F.col(by)), F.lit(share)) == 0)
        for batch in batches(sorted(members, key=lambda at: pairs[at][1].bit_count())):
            for at, v in zip(batch, _batch(rel, [pairs[at] for at in batch], some, fixed), strict=True):
                out[at] = v
    return out


def staged(rel: Relation, pairs: Sequence[tuple[int, int]], rows: DataFrame | None = None, fixed: int = 0, least: int = STAGED_FROM, part: int = STAGE) -> list[Verdict]:
    """The same verdicts; if rows times candidates reach `least`, shares of the rows are sieved first, where the attributes' values have been counted, or else one of `part` hashes.
    A violation there is final, and only candidates with attributes left go through all rows."""
    base = rel.df if rows is None else rows
    if rel.n_rows * len(pairs) < least:
        return candidates(rel, pairs, rows, fixed)
    out: list[Verdict] = [Verdict(lhs, rhs, 0) for lhs, rhs in pairs]
    shares = [s for s in SHARES if rel.n_rows // s >= SHARE_ROWS] if rel.values and all(lhs for lhs, _ in pairs) else []

    def merge(chosen: Sequence[int], verdicts: list[Verdict]) -> None:
        for at, v in zip(chosen, verdicts, strict=True):
            first = out[at]
            out[at] = Verdict(first.lhs, first.rhs, first.invalid | v.invalid, sorted({*first.witnesses, *v.witnesses}))

    def open_() -> tuple[list[int], list[tuple[int, int]]]:
        rest = [at for at, v in enumerate(out) if v.rhs & ~v.invalid]
        return rest, [(pairs[at][0], pairs[at][1] & ~out[at].invalid) for at in rest]

    for share in shares:
        rest, asked = open_()
        if asked:
            merge(rest, _on_share(rel, asked, base, fixed, share))
    if not shares:
        for batch in batches(sorted(range(len(pairs)), key=lambda at: pairs[at][1].bit_count())):
            merge(batch, _batch(rel, [pairs[at] for at in batch], base, fixed, part))
    rest, asked = open_()
    merge(rest, candidates(rel, asked, rows, fixed))
    return out


def mapping(rel: Relation, lhs: int, rhs: int) -> DataFrame:
    """attribute, valid: the classical test, counting the right-side values of each left-side value."""
    keys = [code(i) for i in bits(lhs)]
    per = rel.df.groupBy(*keys).agg(*(F.count_distinct(code(i)).alias(f"d{i}") for i in bits(rhs)))
    worst = per.agg(*(F.coalesce(F.max(f"d{i}"), F.lit(1)).alias(f"d{i}") for i in bits(rhs)))
    cells = F.array(*(F.struct(F.lit(rel.names[i]).alias("attribute"), (F.col(f"d{i}") <= 1).alias("valid")) for i in bits(rhs)))
    return worst.select(F.explode(cells).alias("c")).select("c.attribute", "c.valid")


def holds(rel: Relation, lhs: int, rhs: int) -> bool:
    """Does the relation satisfy the dependency? Stops at the first class with two values."""
    targets = [i for i in bits(rhs & ~lhs)]
    if not targets:
        return True
    per = rel.df.groupBy(*(code(i) for i in bits(lhs))).agg(*(F.min(code(i)).alias(f"lo{i}") for i in targets), *(F.max(code(i)).alias(f"hi{i}") for i in targets))
    bad = F.lit(False)
    for i in targets:
        bad = bad | (F.col(f"lo{i}") != F.col(f"hi{i}"))
    return per.where(bad).limit(1).isEmpty()


def violations(rel: Relation, lhs: int, attribute: int) -> DataFrame:
    """_rid, cls: the rows of the classes that hold two values of the attribute."""
    a = code(attribute)
    keys = [code(i) for i in bits(lhs)]
    bad = rel.df.groupBy(*keys).agg(F.min(a).alias("lo"), F.max(a).alias("hi"), F.min(RID).alias("cls")).where("lo <> hi").select(*keys, "cls")
    return rel.df.select(RID, *keys).join(bad, keys).select(RID, "cls") if keys else rel.df.select(RID).crossJoin(F.broadcast(bad))


def error_rate(rel: Relation, lhs: int, attribute: int) -> DataFrame:
    """g3: the least share of rows to take away for the dependency to hold."""
    keys = [code(i) for i in bits(lhs)]
    most = rel.df.groupBy(*keys, code(attribute)).agg(F.count(F.lit(1)).alias("cnt")).groupBy(*keys).agg(F.max("cnt").alias("most"), F.sum("cnt").alias("cnt"))
    return most.agg(F.round(1 - F.sum("most") / F.sum("cnt"), 9).alias("g3"))


def sketch_rank(rel: Relation, pairs: Sequence[tuple[int, int]]) -> list[tuple[int, int, float]]:
    """Candidates by how nearly the approximate number of values stays when the right side joins the left; orders work, never decides."""
    if not pairs:
        return []
    asked = {m for lhs, rhs in pairs for m in (lhs, lhs | rhs)}
    row = rel.df.agg(*(F.approx_count_distinct(F.hash(*(code(i) for i in bits(m))) if m else F.lit(1)).alias(f"m{m}") for m in sorted(asked))).first()
    return sorted(((lhs, rhs, row[f"m{lhs}"] / max(1, row[f"m{lhs | rhs}"])) for lhs, rhs in pairs), key=lambda x: (-x[2], x[0], x[1]))
