"""Privilege sets packed into BIGINT masks (D6): at most 63 privileges."""

from __future__ import annotations

from pyspark.sql import Column
from pyspark.sql import functions as F


def bit(privilege) -> Column:
    """The mask of one privilege number, 0 to 62; any other number is an error, since it would name another privilege."""
    p = (privilege if isinstance(privilege, Column) else F.lit(privilege)).cast("int")
    wrong = F.raise_error(F.concat(F.lit("a privilege must be 0 to 62, not "), p.cast("string"))).cast("long")
    return F.when(p.between(0, 62) | p.isNull(), F.call_function("shiftleft", F.lit(1).cast("long"), p)).otherwise(wrong)


def holds(mask, privilege) -> Column:
    m = F.col(mask) if isinstance(mask, str) else mask
    return m.bitwiseAND(bit(privilege)) != 0


def includes(upper, lower) -> Column:
    """Whether the upper set strictly includes the lower one."""
    u, v = (F.col(x) if isinstance(x, str) else x for x in (upper, lower))
    return (u.bitwiseAND(v) == v) & (u != v)


def pack(privilege) -> Column:
    """Aggregate privilege numbers into a mask, with map-side combine."""
    return F.bit_or(bit(F.col(privilege) if isinstance(privilege, str) else privilege))


def unpack(mask) -> Column:
    """The sorted array of privilege numbers of a mask."""
    m = F.col(mask) if isinstance(mask, str) else mask
    return F.filter(F.sequence(F.lit(0), F.lit(62)), lambda p: m.bitwiseAND(F.call_function("shiftleft", F.lit(1).cast("long"), p)) != 0)


def mask_value(level, text) -> Column:
    """A4: a sensitive value in full, its first three characters, or its digest."""
    lv, t = (F.col(x) if isinstance(x, str) else x for x in (level, text))
    return F.when(lv == "full", t).when(lv == "partial", F.concat(F.substring(t, 1, 3), F.lit("***"))).otherwise(F.sha2(t, 256))
