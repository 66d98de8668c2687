"""What the corpus operators share: white space, shared scratch space, staged tables, what workers keep."""

from __future__ import annotations

import contextlib
import ctypes
from collections.abc import Callable
from typing import TypeVar

import pyarrow as pa
from pyspark.sql import Column, DataFrame, SparkSession
from pyspark.sql import functions as F

from scc_engine.plans.scratch import discard, made_of, scratch_path, stage  # noqa: F401

#: The six ASCII characters that count as white space.
BLANKS = " \t\n\x0b\x0c\r"
#: The same as a class of regular expressions, and its complement.
BLANK = r"[\x20\x09-\x0D]"
WORD = r"[^\x20\x09-\x0D]+"

UPPER = "ABCDEFGHIJKLMNOPQRSTUVWXYZ"


def read(spark: SparkSession, sf_dir: str, table: str) -> DataFrame:
    return spark.read.parquet(f"{sf_dir}/{table}.parquet")


def text_of(column: str = "text") -> Column:
    """The text, a null one being empty."""
    return F.coalesce(F.col(column), F.lit(""))


def lower_ascii(text: Column) -> Column:
    """A-Z in lower case, all else as it is; the quick way where there is nothing but ASCII."""
    return F.when(F.octet_length(text) == F.char_length(text), F.lower(text)).otherwise(F.translate(text, UPPER, UPPER.lower()))


T = TypeVar("T")
_kept: dict[str, object] = {}


def give_back() -> None:
    """Returns memory that is free in this process to the system, where the C library can."""
    pa.default_memory_pool().release_unused()
    with contextlib.suppress(OSError, AttributeError):
        ctypes.CDLL(None).malloc_trim(0)


def kept(owner: str, make: Callable[[], T]) -> T:
    """What a Python worker keeps from task to task, made when it is first asked for. Workers are used again by later steps, so the next
    owner's takes the place of what was kept."""
    if owner not in _kept:
        if _kept:
            _kept.clear()
            give_back()
        _kept[owner] = make()
    return _kept[owner]
