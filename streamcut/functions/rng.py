"""Reproducible draws: 32 bits of an md5 over the seed, a tag and a key.

The same number in Spark, in Python and in any SQL engine, whatever the partitioning.
"""

from __future__ import annotations

import hashlib

from pyspark.sql import Column
from pyspark.sql import functions as F


def u32(seed: int, tag: str | None, *keys: Column) -> Column:
    head = [F.lit(str(seed))] + ([F.lit(tag)] if tag else [])
    text = F.concat_ws(":", *head, *[k.cast("string") for k in keys])
    return F.conv(F.substring(F.md5(text), 1, 8), 16, 10).cast("long")


def draw(seed: int, tag: str | None, *keys) -> int:
    """Python twin of `u32`."""
    text = ":".join([str(seed), *([tag] if tag else []), *map(str, keys)])
    return int(hashlib.md5(text.encode()).hexdigest()[:8], 16)
