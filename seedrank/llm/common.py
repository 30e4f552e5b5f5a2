"""Pieces shared by the operators of this subpackage."""

from __future__ import annotations

import numpy as np
from pyspark.sql import Column, DataFrame, SparkSession
from pyspark.sql import functions as F

#: ASCII upper- and lower-case letters, for lower-casing A-Z alone.
ASCII_UPPER = "ABCDEFGHIJKLMNOPQRSTUVWXYZ"
ASCII_LOWER = "abcdefghijklmnopqrstuvwxyz"

#: Fixed value: a run of anything but ASCII white space.
WORD = r"[^\x20\x09-\x0D]+"


def table(spark: SparkSession, sf_dir: str, name: str) -> DataFrame:
    return spark.read.parquet(f"{sf_dir}/{name}.parquet")


def ascii_lower(c: Column) -> Column:
    return F.translate(c, ASCII_UPPER, ASCII_LOWER)


def crc_mod(c: Column, m: int) -> Column:
    """crc32 of the key as text, modulo m; a null key counts as the empty text."""
    return F.crc32(F.coalesce(c.cast("string"), F.lit("")).cast("binary")) % m


def hash_share(c: Column, salt: int) -> Column:
    """A repeatable pseudo-random number in [0, 1) for each key."""
    return F.shiftrightunsigned(F.xxhash64(c, F.lit(salt)), 11) / F.lit(float(1 << 53))


def row_key(docs: DataFrame, key: str) -> Column:
    """Tells rows of `docs` apart though their keys are null or alike; only rows alike in every column share one.

    Orders like the key, null last.
    """
    return F.struct(F.col(key).isNull().alias("missing"), F.col(key).alias("key"), F.xxhash64(*docs.columns).alias("row"))


def gram_hash(columns: list[np.ndarray], kind: int, bits: int) -> np.ndarray:
    """Multiply-shift hash of aligned code-point columns to `bits` bits."""
    h = np.full(len(columns[0]), (kind + 1) * 0x9E3779B97F4A7C15 % (1 << 64), dtype=np.uint64)
    m = np.uint64(0xD6E8FEB86659FD93)
    for c in columns:
        h = (h ^ c.astype(np.uint64)) * m
        h ^= h >> np.uint64(29)
    return ((h * m) >> np.uint64(64 - bits)).astype(np.int64)


def flatten_words(words: list[str]) -> tuple[np.ndarray, np.ndarray]:
    """The words as one array of code points, each closed in by 2 and 3, and where each begins."""
    joined = "".join(f"\x02{w}\x03" for w in words)
    lens = np.fromiter((len(w) + 2 for w in words), dtype=np.int64, count=len(words))
    return np.frombuffer(joined.encode("utf-32-le", "surrogatepass"), dtype=np.uint32), np.cumsum(lens) - lens
