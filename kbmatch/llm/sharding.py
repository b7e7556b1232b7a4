"""Sharding by jump consistent hashing, in DataFrame expressions only."""

from __future__ import annotations

from pyspark.sql import Column, DataFrame
from pyspark.sql import functions as F

from .support import Scratch, rank_within

#: Fixed values of the published generator: state = state * MULTIPLIER + 1 modulo 2**64.
MULTIPLIER = 2862933555777941757
_LOW32 = 0xFFFFFFFF


def _times(a: Column, constant: int) -> Column:
    """(a * constant) mod 2**32 for a below 2**32, without leaving a signed long."""
    low = a * F.lit(constant & 0xFFFF)
    high = (a * F.lit(constant >> 16)).bitwiseAND(0xFFFF)
    return (low + F.shiftleft(high, 16)).bitwiseAND(_LOW32)


def _step(hi: Column, lo: Column) -> tuple[Column, Column]:
    """The next state of the generator in two halves of 32 bits; ANSI mode allows no wrap-around."""
    c_hi, c_lo = MULTIPLIER >> 32, MULTIPLIER & _LOW32
    p0, p1 = lo * F.lit(c_lo & 0xFFFF), lo * F.lit(c_lo >> 16)
    low = p0 + F.shiftleft(p1.bitwiseAND(0xFFFF), 16) + F.lit(1)
    carry = F.shiftright(low, 32) + F.shiftright(p1, 16)
    high = (carry.bitwiseAND(_LOW32) + _times(lo, c_hi) + _times(hi, c_lo)).bitwiseAND(_LOW32)
    return high, low.bitwiseAND(_LOW32)


def jump_shard(key: Column, shards: int) -> Column:
    """The shard, 0 to shards-1, of a long key; a null key counts as 0.

    With one more shard a key either stays or moves into the new one.
    """
    key = F.coalesce(key.cast("long"), F.lit(0).cast("long"))

    def jump(state: Column, _: Column) -> Column:
        hi, lo = _step(state["hi"], state["lo"])
        draw = F.shiftright(hi, 1) + F.lit(1)  # the state's upper 31 bits, plus 1
        leap = F.floor((state["next"] + F.lit(1)) * (F.lit(float(1 << 31)) / draw.cast("double")))
        moved = F.struct(hi.alias("hi"), lo.alias("lo"), state["next"].alias("at"), leap.cast("long").alias("next"))
        return F.when(state["next"] >= F.lit(shards), state).otherwise(moved)

    start = F.struct(
        F.shiftrightunsigned(key, 32).alias("hi"), key.bitwiseAND(_LOW32).alias("lo"), F.lit(-1).cast("long").alias("at"), F.lit(0).cast("long").alias("next")
    )
    return F.aggregate(F.sequence(F.lit(1), F.lit(shards + 1)), start, jump, lambda s: s["at"].cast("int"))


def shard(docs: DataFrame, shards: int, key: str = "doc_id", text: str = "text", blocks: int = 64, scratch: Scratch | None = None) -> DataFrame:
    """Deal rows to shards by key and number them in each shard.

    Adds size (UTF-8 bytes plus 1; 1 for null), text_crc32 (0 for null), law 'key', shard, grown_shard (with one
    more shard) and slot (0, 1, ... in each shard by key, checksum, size). Rows that repeat a key share its shard
    and get slots of their own; a null key counts as key 0 and comes first in its shard. An empty table gives no
    rows. Only key, size and checksum are shuffled for the slots.
    """
    scratch = scratch or Scratch(docs.sparkSession, "sharding")
    body = F.coalesce(F.col(text), F.lit(""))
    placed = docs.select(
        F.col(key),
        (F.octet_length(body).cast("long") + 1).alias("size"),
        F.crc32(F.encode(body, "UTF-8")).alias("text_crc32"),
        F.lit("key").alias("law"),
        jump_shard(F.col(key), shards).alias("shard"),
        jump_shard(F.col(key), shards + 1).alias("grown_shard"),
    )
    placed = scratch.keep(placed, "placed")  # narrow; the next steps read it three times
    order = [F.coalesce(F.col(key), F.lit(-(2**63))), F.col("text_crc32"), F.col("size")]
    return rank_within(scratch, placed, ["shard"], order, F.coalesce(F.col(key), F.lit(-(2**63))), blocks, "slot")
