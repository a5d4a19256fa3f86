"""Hashed uniforms: the same value for an id and a salt on any partitioning, retry or engine."""

from __future__ import annotations

import hashlib

from pyspark.sql import Column
from pyspark.sql import functions as F

_SCALE = float(1 << 52)


def unit_hash(pid: Column | str, salt: Column | str) -> Column:
    """u(pid, salt) in [0, 1): the first 13 hexadecimal digits of the md5 of ``salt:pid``."""
    salt = F.lit(salt) if isinstance(salt, str) else salt.cast("string")
    pid = F.col(pid) if isinstance(pid, str) else pid
    digits = F.substring(F.md5(F.concat(salt, F.lit(":"), pid.cast("string"))), 1, 13)
    return F.conv(digits, 16, 10).cast("double") / F.lit(_SCALE)


def unit_hash_py(pid: str, salt: str) -> float:
    return int(hashlib.md5(f"{salt}:{pid}".encode()).hexdigest()[:13], 16) / _SCALE


def unit_hash_sql(pid: str, salt: str) -> str:
    """The same value in DuckDB; ``pid`` and ``salt`` are SQL expressions."""
    return f"(cast(cast(concat('0x', substr(md5(concat({salt}, ':', cast({pid} as varchar))), 1, 13)) as bigint) as double) / 4503599627370496.0)"
