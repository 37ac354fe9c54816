"""Small helpers shared by the operators of this subpackage."""

from __future__ import annotations

from pyspark.sql import Column, DataFrame
from pyspark.sql import functions as F


def free_name(df: DataFrame, name: str) -> str:
    """``name``, or with underscores before it until no column of ``df`` is called so."""
    taken = {c.lower() for c in df.columns}
    while name.lower() in taken:
        name = "_" + name
    return name


def crc32_remainder(id_col: Column, modulus: int) -> Column:
    """crc32 of the id written as text, modulo ``modulus``; null ids count as the empty text."""
    return F.pmod(F.crc32(F.coalesce(id_col.cast("string"), F.lit("")).cast("binary")), F.lit(modulus))


def row_key(id_col: Column, text_col: Column) -> list[Column]:
    """Columns that tell rows apart by id and text without carrying the text."""
    text = F.coalesce(text_col, F.lit(""))
    return [
        F.coalesce(id_col.cast("string"), F.lit("")).alias("_k_id"),
        F.xxhash64(id_col, text_col).alias("_k_hash"),
        F.when(text_col.isNull(), F.lit(-1)).otherwise(F.octet_length(text)).cast("long").alias("_k_len"),
    ]
