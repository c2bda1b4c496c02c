"""Shared helpers of the training-data operators: scratch tables, row keys, text rules.

Scratch tables are Parquet folders below ``spark.checkpoint.dir``; that folder
is shared by the driver and all executors, so a lost executor costs a task
retry and never a table.
"""

from __future__ import annotations

from pyspark.sql import Column, DataFrame, SparkSession
from pyspark.sql import functions as F

from ..session import freed, scratch_root, staged

__all__ = ["BROADCAST_ROWS", "LOWER", "UPPER", "alnum_words", "crc_mod", "freed", "load", "lower_ascii", "scratch_root", "small_side", "space_words", "staged"]

#: The ASCII letters that every text contract lower-cases.
UPPER = "ABCDEFGHIJKLMNOPQRSTUVWXYZ"
LOWER = "abcdefghijklmnopqrstuvwxyz"

#: Rows that may be broadcast; beyond it operators take a shuffled join.
BROADCAST_ROWS = 20_000


def load(spark: SparkSession, sf_dir: str, name: str) -> DataFrame:
    """One of the given tables."""
    return spark.read.parquet(f"{sf_dir}/{name}.parquet")


def lower_ascii(text: Column) -> Column:
    """A-Z become a-z, all else stays; null becomes the empty text."""
    return F.translate(F.coalesce(text, F.lit("")), UPPER, LOWER)


def space_words(text: Column) -> Column:
    """Words between runs of blank, tab, line feed, vertical tab, form feed and carriage return."""
    return F.filter(F.split(lower_ascii(text), r"[\x20\x09-\x0D]+"), lambda w: w != "")


def alnum_words(text: Column) -> Column:
    """Runs of ASCII letters, digits and all characters beyond ASCII."""
    return F.filter(F.split(lower_ascii(text), r"[\x00-\x2F\x3A-\x60\x7B-\x7F]+"), lambda w: w != "")


def small_side(df: DataFrame, rows: int = BROADCAST_ROWS) -> DataFrame:
    """Marks ``df`` for broadcast if a count shows at most ``rows`` rows."""
    return F.broadcast(df) if df.limit(rows + 1).count() <= rows else df


def crc_mod(doc_id: Column, m: int) -> Column:
    """crc32 of the id as text, modulo ``m``; a null id counts as the empty text."""
    return F.pmod(F.crc32(F.coalesce(doc_id.cast("string"), F.lit("")).cast("binary")), F.lit(m))
