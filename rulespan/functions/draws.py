"""Uniform draws from hashed keys, equal on every engine."""

from __future__ import annotations

import hashlib

from pyspark.sql import Column
from pyspark.sql import functions as F


def draw(seed: int, key: str) -> float:
    """First eight hex digits of md5(seed:key) / 2**32."""
    return int(hashlib.md5(f"{seed}:{key}".encode()).hexdigest()[:8], 16) / 2.0**32


def draw_column(seed: int, key: Column) -> Column:
    return F.conv(F.substring(F.md5(F.concat(F.lit(f"{seed}:"), key).cast("binary")), 1, 8), 16, 10).cast("bigint") / F.lit(2.0**32)


def draw_twin(seed: int, key: str) -> str:
    return f"(('0x' || substr(md5('{seed}:' || {key}), 1, 8))::bigint / 4294967296.0)"
