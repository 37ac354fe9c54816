"""Sharding by jump consistent hashing, in DataFrame functions only.

Each key seeds a linear congruential generator; its draws are the shard counts at which
the key would move. The last such count within ``n`` names the shard, so going from
``n`` to ``n + 1`` shards moves about one key in ``n + 1``, always into the new shard.
No ring table exists, and assignment is a projection without a shuffle.
"""

from __future__ import annotations

import math

from pyspark.sql import Column, DataFrame, Window
from pyspark.sql import functions as F

from sketchnn.llm.columns import free_name

# Multiplier and increment of the published jump-hash generator.
MULTIPLIER = 2862933555777941757
INCREMENT = 1

_MASK = (1 << 32) - 1
_M_HIGH, _M_LOW = MULTIPLIER >> 32, MULTIPLIER & _MASK
#: Rows of the (shard, bucket) offsets table, which is broadcast; it does not grow with the data.
OFFSET_ROWS = 65536


def _product32(x: Column, m: int) -> tuple[Column, Column]:
    """x * m for unsigned 32-bit x and m, as (high, low) halves, with no step over 63 bits."""
    p0 = x.bitwiseAND(F.lit(0xFFFF)) * F.lit(m)
    p1 = F.shiftrightunsigned(x, 16) * F.lit(m)
    t = p0 + F.shiftleft(p1.bitwiseAND(F.lit(0xFFFF)), 16)
    return F.shiftrightunsigned(t, 32) + F.shiftrightunsigned(p1, 16), t.bitwiseAND(F.lit(_MASK))


def _advance(high: Column, low: Column) -> tuple[Column, Column]:
    """The generator's next state, as unsigned 32-bit halves held in longs."""
    carry, new_low = _product32(low, _M_LOW)
    cross1 = _product32(high, _M_LOW)[1]
    cross2 = _product32(low, _M_HIGH)[1]
    stepped = new_low + F.lit(INCREMENT)
    new_high = carry + cross1 + cross2 + F.shiftrightunsigned(stepped, 32)
    return new_high.bitwiseAND(F.lit(_MASK)), stepped.bitwiseAND(F.lit(_MASK))


def key64(col: Column, kind: str) -> Column:
    """A 64-bit key: integers as they are, all else (and null) by xxhash64."""
    if kind in ("tinyint", "smallint", "int", "bigint"):
        return F.coalesce(col.cast("long"), F.xxhash64(F.lit(None).cast("long")))
    return F.xxhash64(col)


def jump_shards(key: Column, n: int) -> tuple[Column, Column]:
    """Shard of a 64-bit key among ``n`` shards, and among ``n + 1``.

    The draws rise strictly, so ``n + 1`` draws always suffice; for large ``n`` 40 + 6 ln n
    draws are unrolled and a key that would need more (never seen) raises an error.
    """
    if n < 1:
        raise ValueError("at least one shard is needed")
    draws = min(n + 1, 40 + math.ceil(6 * math.log(n + 1)))
    start = F.struct(
        F.shiftrightunsigned(key, 32).alias("h"), key.bitwiseAND(F.lit(_MASK)).alias("l"),
        F.lit(0).cast("long").alias("at_n"), F.lit(0).cast("long").alias("at_n1"), F.lit(0).cast("long").alias("j"),
    )

    def step(s: Column, _: Column) -> Column:
        high, low = _advance(s["h"], s["l"])
        here = s["j"]
        draw = F.shiftrightunsigned(high, 1) + F.lit(1)
        nxt = F.floor((here + 1).cast("double") * (F.lit(float(1 << 31)) / draw.cast("double"))).cast("long")
        return F.when(here > n, s).otherwise(F.struct(
            high.alias("h"), low.alias("l"),
            F.when(here < n, here).otherwise(s["at_n"]).alias("at_n"),
            here.alias("at_n1"), nxt.alias("j"),
        ))

    end = F.aggregate(F.sequence(F.lit(1), F.lit(draws)), start, step)
    checked = F.when(end["j"] > n, end).otherwise(F.raise_error(F.lit("jump hash needs more draws")).cast("struct<h:bigint,l:bigint,at_n:bigint,at_n1:bigint,j:bigint>")) if draws < n + 1 else end
    return checked["at_n"].cast("int"), checked["at_n1"].cast("int")


def assign_shards(df: DataFrame, key: str, n: int, shard: str = "shard", grown: str | None = None) -> DataFrame:
    """``df`` with each row's shard, and with ``grown`` its shard were there one more.

    The key and ``n`` alone decide; rows of one key stay together. Null keys share one
    shard. Other columns stay, but one called like a new one is replaced; no shuffle.
    """
    if key in (shard, grown):
        raise ValueError("the key's column cannot take the shard")
    df = df.drop(*[x for x in (shard, grown) if x])
    both = free_name(df, "_both")
    now, more = jump_shards(key64(F.col(f"`{key}`"), dict(df.dtypes)[key]), n)
    out = df.withColumn(both, F.struct(now.alias("now"), more.alias("more"))).withColumn(shard, F.col(both)["now"])
    return (out.withColumn(grown, F.col(both)["more"]) if grown else out).drop(both)


def number_slots(df: DataFrame, shard: str, n: int, order: list[Column], slot: str = "slot") -> DataFrame:
    """Number the rows of each shard from 0 without gaps, in the order of a hash of ``order``.

    A window over a whole shard would be one task. Rows go to hash-ordered buckets
    instead; counts by (shard, bucket), at most about ``OFFSET_ROWS`` rows whatever the
    input, give each bucket its first number, and a window numbers rows within it. Rows
    alike in all of ``order`` tie, and any numbering of them is the same result.
    """
    digits = max(1, math.ceil(math.log(max(1, OFFSET_ROWS // n), 16)) - (16 ** math.ceil(math.log(max(1, OFFSET_ROWS // n), 16)) > max(1, OFFSET_ROWS // n)))
    sort, bucket, first = (free_name(df, c) for c in ("_sort", "_bucket", "_first"))
    mark = F.md5(F.concat_ws(":", *[F.coalesce(c.cast("string"), F.lit("null")) for c in order]).cast("binary"))
    keyed = df.withColumn(sort, mark).withColumn(bucket, F.substring(sort, 1, digits))
    counts = keyed.groupBy(shard, bucket).agg(F.count(F.lit(1)).alias("_n"))
    before = Window.partitionBy(shard).orderBy(bucket).rowsBetween(Window.unboundedPreceding, -1)
    offsets = counts.select(shard, bucket, F.coalesce(F.sum("_n").over(before), F.lit(0)).alias(first))
    within = Window.partitionBy(shard, bucket).orderBy(sort)
    numbered = keyed.withColumn(slot, F.row_number().over(within).cast("long") - 1)
    return (
        numbered.join(F.broadcast(offsets), [shard, bucket])
        .withColumn(slot, F.col(slot) + F.col(first)).drop(sort, bucket, first)
    )


def shard_report(docs: DataFrame, n: int = 8) -> DataFrame:
    """Digest of sharding ``docs`` (doc_id, text): one row per row, without its text.

    Null text: size 1 (no bytes plus one) and a null checksum. Repeated rows get slots of
    their own. An empty table gives an empty result.
    """
    narrow = docs.select(
        F.col("doc_id"),
        (F.coalesce(F.octet_length("text"), F.lit(0)) + 1).cast("long").alias("size"),
        F.crc32(F.col("text").cast("binary")).alias("text_crc32"),
    )
    placed = assign_shards(narrow, "doc_id", n, "shard", "grown_shard")
    order = [F.col("doc_id"), F.col("size"), F.col("text_crc32")]
    return number_slots(placed, "shard", n, order).select(
        "doc_id", "size", "text_crc32", F.lit("key").alias("law"), "shard", "slot", "grown_shard"
    )
