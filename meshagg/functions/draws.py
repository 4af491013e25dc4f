"""Deterministic uniform draws, the same in Spark and in plain SQL, whatever the partitioning."""

from __future__ import annotations

from pyspark.sql import Column
from pyspark.sql import functions as F

SCALE = 2**32


def _text(key) -> Column:
    return (F.lit(key) if not isinstance(key, Column) else key).cast("string")


def digest(*keys) -> Column:
    return F.md5(F.concat_ws("|", *map(_text, keys)).cast("binary"))


def part(hexes: Column, nth: int = 0) -> Column:
    """The nth of four 32-bit numbers of a digest."""
    return F.conv(F.substring(hexes, 1 + 8 * nth, 8), 16, 10).cast("long")


def draw(*keys) -> Column:
    """Uniform in [0, 1) for a key made of columns, texts and numbers."""
    return part(digest(*keys)) / F.lit(float(SCALE))


def digest_sql(*keys: str) -> str:
    return f"md5(concat_ws('|', {', '.join(keys)}))"


def part_sql(hexes: str, nth: int = 0) -> str:
    return f"('0x' || substr({hexes}, {1 + 8 * nth}, 8))::BIGINT"


def draw_sql(*keys: str) -> str:
    return f"({part_sql(digest_sql(*keys))} / 4294967296.0)"
