"""Counter-based random draws: the same on any layout, after any retry, and in plain SQL.

A draw is the integer of seven hexadecimal digits of an md5 of its labels, joined by colons.
"""

from __future__ import annotations

import hashlib

from pyspark.sql import Column
from pyspark.sql import functions as F

SCALE = 1 << 28


def draw(*labels: Column | str | int, digits_from: int = 1) -> Column:
    """A 28-bit integer as BIGINT."""
    text = F.concat_ws(":", *(x.cast("string") if isinstance(x, Column) else F.lit(str(x)) for x in labels))
    return F.conv(F.substring(F.md5(text), digits_from, 7), 16, 10).cast("long")


def draw_sql(*labels: str, digits_from: int = 1) -> str:
    """The same in DuckDB SQL; labels are SQL expressions."""
    text = " || ':' || ".join(f"CAST({x} AS VARCHAR)" for x in labels)
    return f"CAST('0x' || substr(md5({text}), {digits_from}, 7) AS BIGINT)"


def draw_value(*labels: object) -> int:
    """The same on the driver."""
    return int(hashlib.md5(":".join(map(str, labels)).encode()).hexdigest()[:7], 16)
