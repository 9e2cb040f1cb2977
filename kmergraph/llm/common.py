"""Helpers that several text operators share."""

from __future__ import annotations

import ctypes

import pyarrow as pa
from pyspark.sql import Column, DataFrame, SparkSession
from pyspark.sql import functions as F

#: A word is a run of anything but ASCII white space (Java regular expression).
WORD = r"[^\x20\x09-\x0D]+"


_trim = getattr(ctypes.CDLL(None), "malloc_trim", None)


def load(spark: SparkSession, sf_dir: str, table: str) -> DataFrame:
    return spark.read.parquet(f"{sf_dir}/{table}.parquet")


def n_words(text: Column) -> Column:
    """Number of words of a text; a null text has none."""
    return F.coalesce(F.regexp_count(text, F.lit(WORD)), F.lit(0)).cast("long")


def shuffle_width(spark: SparkSession) -> int:
    return int(spark.conf.get("spark.sql.shuffle.partitions", "200"))


def words_of(text: str | None) -> list[bytes]:
    """Words of a text as UTF-8; ``bytes.split`` splits on exactly the six ASCII white-space bytes."""
    return text.encode("utf-8", "surrogatepass").split() if text else []


def trim() -> None:
    """Give memory that a batch no longer needs back to the system: idle workers keep it otherwise."""
    pa.default_memory_pool().release_unused()
    if _trim is not None:
        _trim(0)


def plain_strings(frame):
    """The frame with strings as Python objects: chunked string arrays of filtered frames cannot go back to Arrow."""
    return frame.astype({c: object for c in frame.columns if str(frame[c].dtype) in ("str", "string")})
