"""Sharding by jump consistent hashing, in DataFrame functions only.

A key's shard is found by a walk over a 64-bit linear congruential sequence: each
state gives the next shard count at which the key would move, and the walk ends once
that count is beyond the number of shards. No ring table is kept. With one more shard
a key either stays or moves into the new shard, so about 1/(n+1) of the rows move.

Cases: a null key counts as key 0; a null text has no bytes (size 1, checksum 0);
repeated rows share a shard and get slots of their own; an empty table gives no rows;
further columns of the input are dropped.
"""

from __future__ import annotations

from pyspark.sql import Column, DataFrame
from pyspark.sql import functions as F

from nearpairs.llm.common import number_within, text_bytes

#: Fixed values of jump consistent hashing: the multiplier of its sequence, and 2^31.
MULTIPLIER = 2862933555777941757
UNIT = 2147483648.0

#: Steps that nearly every walk needs at most; longer walks go on in a second loop.
SHORT_WALK = 64


def _walk(state: str, steps: str, shards: int) -> str:
    """SQL that advances ``state`` (hi, lo, b, j) until j >= shards, steps times at most.

    Products are taken modulo 2^64 in parts that stay below 2^63, since Spark's ANSI
    arithmetic raises on overflow.
    """
    low16, high16, high = MULTIPLIER & 0xFFFF, (MULTIPLIER >> 16) & 0xFFFF, MULTIPLIER >> 32
    low = f"(s.lo * {low16}L + shiftleft((s.lo * {high16}L) & 65535L, 16) + 1L)"
    carry = f"(shiftright({low}, 32) + shiftright(s.lo * {high16}L, 16))"
    hi = f"(({carry} + s.lo * {high}L + s.hi * {low16}L + shiftleft((s.hi * {high16}L) & 65535L, 16)) & 4294967295L)"
    jump = f"cast(floor(cast(s.j + 1 as double) * ({UNIT}D / cast(shiftright({hi}, 1) + 1 as double))) as bigint)"
    step = f"named_struct('hi', {hi}, 'lo', {low} & 4294967295L, 'b', s.j, 'j', {jump})"
    return f"aggregate({steps}, {state}, (s, i) -> if(s.j >= {shards}L, s, {step}))"


def jump_shard(key: str, shards: int) -> Column:
    """Struct (b, j): the key's shard among ``shards``, and the shard count less one at which it moves next."""
    if shards < 1:
        raise ValueError("shards must be positive")
    k = f"coalesce(cast({key} as bigint), 0L)"
    start = f"named_struct('hi', shiftrightunsigned({k}, 32), 'lo', {k} & 4294967295L, 'b', -1L, 'j', 0L)"
    walked = _walk(start, f"sequence(1, {min(shards, SHORT_WALK)})", shards)
    if shards > SHORT_WALK:
        rest = _walk("w", f"if(w.j >= {shards}L, cast(array() as array<int>), sequence(1, {shards}))", shards)
        walked = f"transform(array({walked}), w -> {rest})[0]"
    return F.expr(walked)


def assign_shards(docs: DataFrame, shards: int = 8, key: str = "doc_id", text: str = "text") -> DataFrame:
    """One row per document: key, size, text_crc32, law, shard, slot and grown_shard.

    slot numbers the rows of a shard without gaps from 0, ascending by key; grown_shard
    is the shard when one more is appended.
    """
    body = text_bytes(text)
    narrow = docs.select(
        F.col(key).alias(key),
        (F.octet_length(body).cast("long") + 1).alias("size"),
        F.crc32(body).alias("text_crc32"),
        jump_shard(f"`{key}`", shards).alias("_jump"),
    ).select(
        key, "size", "text_crc32", F.lit("key").alias("law"),
        F.col("_jump.b").cast("int").alias("shard"),
        F.when(F.col("_jump.j") == shards, F.lit(shards)).otherwise(F.col("_jump.b")).cast("int").alias("grown_shard"),
    )
    numbered = number_within(narrow, ["shard"], [key, "text_crc32", "size"], "slot")
    return numbered.select(key, "size", "text_crc32", "law", "shard", "slot", "grown_shard")
