"""Samples by a hash of a key: the same rows whenever and wherever they are drawn, in any engine that has MD5."""

from __future__ import annotations

from pyspark.sql import Column, DataFrame
from pyspark.sql import functions as F


def _place(key: Column, seed: int) -> Column:
    """0 to 9,999 by the first 32 bits of MD5."""
    return F.conv(F.substring(F.md5(F.concat_ws(":", F.lit(str(seed)), key.cast("string"))), 1, 8), 16, 10).cast("bigint") % 10_000


def sample(rows: DataFrame, key: str, share: float, seed: int = 0) -> DataFrame:
    """About `share` of the rows; all rows of a key are drawn or none."""
    return rows.where(_place(F.col(key), seed) < int(share * 10_000))


def sample_by(rows: DataFrame, key: str, stratum: str, shares: dict, seed: int = 0) -> DataFrame:
    """About shares[s] of the rows whose stratum is s; none of other strata."""
    wanted = F.lit(0)
    for value, share in shares.items():
        wanted = F.when(F.col(stratum) == value, int(share * 10_000)).otherwise(wanted)
    return rows.where(_place(F.col(key), seed) < wanted)


def sample_sql(key: str, share: str, seed: int = 0) -> str:
    """The same as a condition for DuckDB; share: a figure out of 10,000, or an expression."""
    return f"CAST(('0x' || substr(md5('{seed}:' || {key}), 1, 8)) AS BIGINT) % 10000 < {share}"
