"""Pieces that the training-data operators share: words, stable row keys, shared storage."""

from __future__ import annotations

from pyspark.sql import Column, DataFrame, SparkSession
from pyspark.sql import functions as F

from finegrain.sources.checkpoint import stash

__all__ = ["LETTER_WORD", "LOWER_BYTES", "SPACE_WORD", "ascii_lower", "fold", "most_frequent", "sampled", "small_side", "stash", "table", "words"]

#: The word patterns of the operators' contracts.
SPACE_WORD = r"[^\x20\x09-\x0D]+"
LETTER_WORD = r"[^\x00-\x2F\x3A-\x60\x7B-\x7F]+"

UPPER, LOWER = "ABCDEFGHIJKLMNOPQRSTUVWXYZ", "abcdefghijklmnopqrstuvwxyz"
#: The same lowering for UTF-8 bytes: only A-Z change.
LOWER_BYTES = bytes(b + 32 if 65 <= b <= 90 else b for b in range(256))


def table(spark: SparkSession, sf_dir: str, name: str, *columns: str) -> DataFrame:
    """The named columns of one of the given tables; Spark's reader alone opens it."""
    df = spark.read.parquet(f"{sf_dir}/{name}.parquet")
    return df.select(*columns) if columns else df


def ascii_lower(text: Column) -> Column:
    """Lower-case A-Z only.  A pure-ASCII text takes the fast built-in, any other translate()."""
    plain = F.length(text) == F.octet_length(text)
    return F.when(plain, F.lower(text)).otherwise(F.translate(text, UPPER, LOWER))


def words(text: Column, pattern: str) -> Column:
    """All words of a text, null counting as empty."""
    return F.regexp_extract_all(F.coalesce(text, F.lit("")), F.lit(pattern), F.lit(0))


def fold(column: str) -> Column:
    """crc32 of the id as text, modulo 5: the folds of the learning operators; null falls in fold 0."""
    return F.coalesce(F.crc32(F.col(column).cast("string").cast("binary")), F.lit(0)) % 5


def most_frequent(counts: DataFrame, most: int) -> list:
    """Rows (h, c) of the most frequent keys, at most ``most``, by count, then key.

    A histogram over eighths of powers of two finds the count from which on there are at most so
    many, and only those rows travel: an ordered limit would send that many from every partition.
    """
    level = F.floor(F.log2("c") * 8).cast("int")
    bars = {r["b"]: r["n"] for r in counts.groupBy(level.alias("b")).agg(F.count("*").alias("n")).collect()}  # under 600 rows
    total, least = 0, None
    for b in sorted(bars, reverse=True):
        total += bars[b]
        if total > most:
            break
        least = b
    if least is None:
        return []
    return sorted(counts.where(level >= least).select("h", "c").collect(), key=lambda r: (-r["c"], r["h"]))


def sampled(df: DataFrame, key: Column, rows: int, of: int | None = None) -> DataFrame:
    """About ``rows`` rows of df, those whose hash of ``key`` falls in a share of its range; all where there are fewer. ``of`` is the number of rows if known."""
    n = df.count() if of is None else of
    return df if n <= rows else df.where(F.pmod(F.xxhash64(key, F.lit("sample")), F.lit(1 << 40)) < int(rows / n * (1 << 40)))


def small_side(df: DataFrame, rows: int, limit: int) -> DataFrame:
    """Broadcast a side only when its counted rows are within the stated limit."""
    return F.broadcast(df) if rows <= limit else df


