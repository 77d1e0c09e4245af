"""Draws that depend on their key alone, so that neither partitions nor reruns change them. SQL text beside columns, for oracles."""

from __future__ import annotations

from pyspark.sql import Column
from pyspark.sql import functions as F

#: Bits of a draw.
BITS = 48


def _digits(*parts) -> Column:
    """Twelve hex digits from the parts, joined by colons."""
    cols = [F.lit(str(p)) if not isinstance(p, Column) else p.cast("string") for p in parts]
    return F.substring(F.md5(F.concat_ws(":", *cols).cast("binary")), 1, 12)


def h48(*parts) -> Column:
    """A number below 2^48 from the parts, joined by colons."""
    return F.conv(_digits(*parts), 16, 10).cast("bigint")


def under(limit: int, *parts) -> Column:
    """h48(parts) < limit (below 2^48), from the digits as text, which sort as their numbers do."""
    return _digits(*parts) < F.lit(f"{limit:012x}")


def h48_sql(*parts: str) -> str:
    """The same in DuckDB; parts are SQL texts."""
    return "('0x' || substr(md5(concat_ws(':', " + ", ".join(f"({p})::varchar" for p in parts) + ")), 1, 12))::bigint"


def unit(*parts) -> Column:
    """A double in [0, 1)."""
    return h48(*parts) / F.lit(float(1 << BITS))


def below(limit: Column, *parts) -> Column:
    """A whole number in [0, limit) for limits to 10^37, as decimal(38,0), from two draws."""
    wide = h48(*parts, F.lit("hi")).cast("decimal(20,0)") * F.lit(1 << BITS).cast("decimal(16,0)") + h48(*parts, F.lit("lo")).cast("decimal(20,0)")
    return (wide.cast("decimal(38,0)") % limit.cast("decimal(38,0)")).cast("decimal(38,0)")


def below_sql(limit: str, *parts: str) -> str:
    return f"(({h48_sql(*parts, repr('hi'))})::hugeint * {1 << BITS} + ({h48_sql(*parts, repr('lo'))})::hugeint) % ({limit})"
