"""Random draws that are pure functions of their keys, equal in Spark, Python and other SQL engines.

A draw is the first eight hexadecimal digits of an md5 digest over seed, purpose and keys, divided by 2**32.
"""

from __future__ import annotations

import hashlib
import math

from pyspark.sql import Column
from pyspark.sql import functions as F


def _key(parts) -> Column:
    return F.concat_ws("|", *(p.cast("string") if isinstance(p, Column) else F.lit(str(p)) for p in parts))


def u(*parts: object) -> float:
    """A number in [0, 1)."""
    return int(hashlib.md5("|".join(map(str, parts)).encode()).hexdigest()[:8], 16) / 2**32


def u_col(*parts: Column | str | int) -> Column:
    """The same draw as a column; plain values are literals."""
    return F.conv(F.substring(F.md5(_key(parts)), 1, 8), 16, 10).cast("double") / F.lit(2.0**32)


def u_sql(*parts: str | int) -> str:
    """The same draw for DuckDB; parts are SQL expressions, plain words in quotes."""
    return f"(('0x' || substr(md5(concat_ws('|', {', '.join(map(str, parts))})), 1, 8))::BIGINT / 4294967296.0::DOUBLE)"


def pick(n: int, *parts: object) -> int:
    return int(u(*parts) * n)


def pick_col(n: Column, *parts: Column | str | int) -> Column:
    return F.floor(u_col(*parts) * n).cast("long")


def exponential_slots(mean: float, draw: float, shift: float = 0.0) -> int:
    """Slots of one millisecond that an exponential delay takes, at least one; shift is the sender's clock less the receiver's."""
    return max(1, math.ceil(-mean * math.log(1 - draw) + shift))


def exponential_slots_col(mean: Column, draw: Column) -> Column:
    return F.greatest(F.lit(1), F.ceil(-mean * F.log(1 - draw)).cast("int"))
