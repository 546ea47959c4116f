"""Hash randomness that another SQL engine reproduces: md5, never rand() or xxhash64()."""

from __future__ import annotations

from pyspark.sql import Column
from pyspark.sql import functions as F


def h(*parts: Column | str | int) -> Column:
    """A whole number below 2^32 from the parts joined by colons; texts are literals."""
    text = F.concat_ws(":", *(p.cast("string") if isinstance(p, Column) else F.lit(str(p)) for p in parts))
    return F.conv(F.substring(F.md5(text.cast("binary")), 1, 8), 16, 10).cast("bigint")


def u(*parts: Column | str | int) -> Column:
    """A number in [0, 1)."""
    return h(*parts) / F.lit(4294967296.0)
