"""Uniform numbers in [0, 1) that any engine with md5 reproduces."""

from __future__ import annotations

from pyspark.sql import Column
from pyspark.sql import functions as F


def uniform(*parts: Column | str | int) -> Column:
    """The first eight hex digits of the md5 of the parts joined by ``|``, as a share of 2^32. Strings are literals."""
    cols = [p if isinstance(p, Column) else F.lit(str(p)) for p in parts]
    digits = F.substring(F.md5(F.concat_ws("|", *[c.cast("string") for c in cols])), 1, 8)
    return F.conv(digits, 16, 10).cast("bigint") / F.lit(4294967296.0)
