"""Functions for SQL: the generator's step, the split's size, a component count, and a table function that decomposes a group."""

from __future__ import annotations

from collections.abc import Iterator

import numpy as np
import pandas as pd
from pyspark.sql import SparkSession
from pyspark.sql import functions as F
from pyspark.sql import types as T

from scc_engine.operators.decompose import partition_size
from scc_engine.operators.local import solve
from scc_engine.operators.rng import INCREMENT, MULTIPLIER


def lcg_step(x: pd.Series, modulus: pd.Series) -> pd.Series:
    """The generator in pandas; the engine itself uses columns, this is for parity and for SQL."""
    return (x * MULTIPLIER + INCREMENT) % modulus


def split_size(n: pd.Series, m: pd.Series) -> pd.Series:
    return pd.Series([partition_size(int(a), int(b)) for a, b in zip(n, m, strict=True)])


def scc_count(src: pd.Series, dst: pd.Series) -> int:
    """How many components a group's edges form; a group must fit a task."""
    ids, comp = solve(src.to_numpy(np.int64), dst.to_numpy(np.int64), np.empty(0, dtype=np.int64))
    return int(len(np.unique(comp)))


class LocalComponents:
    """local_components(TABLE(edges) PARTITION BY sub): v and component of each partition's edges (src, dst)."""

    def __init__(self) -> None:
        self.src: list[int] = []
        self.dst: list[int] = []

    def eval(self, row) -> None:
        self.src.append(row["src"])
        self.dst.append(row["dst"])

    def terminate(self) -> Iterator[tuple[int, int]]:
        ids, comp = solve(np.array(self.src, dtype=np.int64), np.array(self.dst, dtype=np.int64), np.empty(0, dtype=np.int64))
        yield from zip(ids.tolist(), comp.tolist(), strict=True)


def register_all(spark: SparkSession) -> None:
    spark.udf.register("lcg", F.pandas_udf(lcg_step, T.LongType(), F.PandasUDFType.SCALAR))
    spark.udf.register("partition_size", F.pandas_udf(split_size, T.LongType(), F.PandasUDFType.SCALAR))
    spark.udf.register("scc_count", F.pandas_udf(scc_count, T.LongType(), F.PandasUDFType.GROUPED_AGG))
    spark.udtf.register("local_components", F.udtf(LocalComponents, returnType="v bigint, component bigint"))
    spark.sql("CREATE OR REPLACE TEMPORARY FUNCTION ternary_child(i BIGINT, b BIGINT) RETURNS BIGINT RETURN 3 * i + b")
