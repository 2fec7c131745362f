"""Hash variates in [0, 1): the only randomness in the package, so that retried tasks move nothing."""

from __future__ import annotations

from pyspark.sql import Column
from pyspark.sql import functions as F

BITS = 52


def unit(label: str, seed: int, *keys: str | Column) -> Column:
    """First 13 hexadecimal digits of the md5 of ``label:seed:key...`` over 2^52; any SQL engine can repeat it."""
    parts = [F.lit(f"{label}:{seed}"), *((F.col(k) if isinstance(k, str) else k).cast("string") for k in keys)]
    return F.conv(F.substring(F.md5(F.concat_ws(":", *parts)), 1, 13), 16, 10).cast("double") / F.lit(float(1 << BITS))


def unit_fast(label: str, seed: int, *keys: str | Column) -> Column:
    """The same from a cheaper hash, for very large builds."""
    h = F.xxhash64(F.lit(label), F.lit(seed), *keys)
    return F.shiftrightunsigned(h, 64 - BITS).cast("double") / F.lit(float(1 << BITS))


def unit_sql(label: str, seed: int, *keys: str) -> str:
    """``unit`` in DuckDB."""
    text = "||':'||".join([f"'{label}:{seed}'", *(f"({k})::VARCHAR" for k in keys)])
    return f"(('0x'||substr(md5({text}),1,13))::BIGINT/{float(1 << BITS)!r})"
