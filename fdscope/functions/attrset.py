"""Attribute sets as bit masks: column i of a relation is bit 1 << i.

On the driver a mask is one integer of any width. In columns it is one bigint of WORD bits, or several (`mask`, `mask_1`, ..) for wider relations.
"""

from __future__ import annotations

from collections.abc import Iterable, Iterator, Sequence
from functools import reduce

from pyspark.sql import Column, Row
from pyspark.sql import functions as F

#: Bits of a mask that one bigint column carries.
WORD = 62


def bits(mask: int) -> Iterator[int]:
    """The attribute numbers of a mask, ascending."""
    while mask:
        low = mask & -mask
        yield low.bit_length() - 1
        mask ^= low


def mask_of(attributes: Iterable[int]) -> int:
    return reduce(lambda m, i: m | 1 << i, attributes, 0)


def names_of(mask: int, names: Sequence[str]) -> str:
    return ",".join(names[i] for i in bits(mask))


def mask_from_names(text: str | Iterable[str], names: Sequence[str]) -> int:
    parts = [p for p in text.split(",") if p] if isinstance(text, str) else list(text)
    at = {n: i for i, n in enumerate(names)}
    return mask_of(at[p] for p in parts)


def is_subset(small: int, large: int) -> bool:
    return small & ~large == 0


def code(i: int) -> str:
    """Name of the encoded column of attribute i."""
    return f"c{i}"


def any_bits(flags: dict[int, Column]) -> Column:
    """The mask of the attributes whose condition holds."""
    terms = [F.when(c, F.lit(1 << i).cast("long")).otherwise(F.lit(0).cast("long")) for i, c in flags.items()]
    return reduce(lambda a, b: a.bitwiseOR(b), terms, F.lit(0).cast("long"))


def word_names(prefix: str, n: int) -> list[str]:
    """The columns that carry a mask over n attributes."""
    return [prefix, *(f"{prefix}_{w}" for w in range(1, -(-n // WORD)))]


def word(mask: int, w: int) -> int:
    return mask >> WORD * w & (1 << WORD) - 1


def words_of(mask: int, n: int) -> list[int]:
    return [word(mask, w) for w in range(max(1, -(-n // WORD)))]


def mask_columns(prefix: str, flags: Sequence[Column]) -> list[Column]:
    """The mask of the attributes whose condition holds, as the columns `word_names`."""
    names = word_names(prefix, len(flags))
    return [any_bits(dict(enumerate(flags[WORD * w : WORD * w + WORD]))).alias(name) for w, name in enumerate(names)]


def has_bit_sql(prefix: str, i: int) -> str:
    """Is attribute i in the mask that the columns carry?"""
    return f"({prefix if i < WORD else f'{prefix}_{i // WORD}'} & {1 << i % WORD}L != 0)"


def has_bit(prefix: str, i: int) -> Column:
    return F.expr(has_bit_sql(prefix, i))


def row_mask(row: Row, prefix: str, n: int) -> int:
    """The mask of a collected row."""
    return sum(row[name] << WORD * w for w, name in enumerate(word_names(prefix, n)))


def is_mask(prefix: str, mask: int, n: int) -> Column:
    same = [F.col(name) == F.lit(word(mask, w)).cast("long") for w, name in enumerate(word_names(prefix, n))]
    return reduce(lambda a, b: a & b, same)


def agreement(left: str, right: str, n: int, prefix: str = "mask") -> list[Column]:
    """The attributes on which two rows, given as struct columns (or aliases) of codes, agree."""
    return mask_columns(prefix, [F.col(f"{left}.{code(i)}") == F.col(f"{right}.{code(i)}") for i in range(n)])


def names_column(mask: Column, names: Sequence[str]) -> Column:
    """The names of a mask column, joined by commas in schema order."""
    return F.array_join(F.filter(F.array(*(F.when(mask.bitwiseAND(F.lit(1 << i).cast("long")) != 0, F.lit(n)) for i, n in enumerate(names))), lambda x: x.isNotNull()), ",")
