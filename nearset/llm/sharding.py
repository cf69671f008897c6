"""Jump consistent hashing of stable keys to shards, in column expressions only.

A key's shard follows from the key and the number of shards; with one more shard, rows move only into the
new one, about one in (shards + 1) of them. There is no ring and no table.

Defined results: a null key takes key 0's place; repeated keys share a shard; a null text has size 1 and
the checksum of no bytes; an empty table gives no rows; columns besides key and text are not read.
"""

from __future__ import annotations

from pyspark.sql import Column, DataFrame
from pyspark.sql import functions as F

from . import common

#: The generator's multiplier, and the range of its upper 31 bits.
MULTIPLIER, RANGE = 2862933555777941757, float(1 << 31)
_LOW, _HIGH = MULTIPLIER & 0xFFFFFFFF, MULTIPLIER >> 32
_MASK = 0xFFFFFFFF


def _advance(state: Column) -> Column:
    """state * MULTIPLIER + 1 modulo 2**64 on halves of 32 bits, so that no product leaves a signed long."""
    high, low = state["high"], state["low"]
    m0, m1 = _LOW & 0xFFFF, _LOW >> 16
    upper = low * F.lit(m1)
    first = low * F.lit(m0) + F.shiftleft(upper.bitwiseAND(F.lit(0xFFFF)), 16) + F.lit(1)
    carry = F.shiftright(first, 32) + F.shiftright(upper, 16)
    crossed = (low * F.lit(_HIGH)).bitwiseAND(F.lit(_MASK))
    turned = high * F.lit(m0) + F.shiftleft((high * F.lit(m1)).bitwiseAND(F.lit(0xFFFF)), 16)
    return F.struct((carry + crossed + turned).bitwiseAND(F.lit(_MASK)).alias("high"), first.bitwiseAND(F.lit(_MASK)).alias("low"))


def jump_shard(key: Column, shards: int) -> Column:
    """Shard (0 .. shards - 1) of a long key.

    Each jump lands at least one shard further, so ``shards`` steps always suffice; a step after the last
    jump changes nothing.
    """
    if shards < 1:
        raise ValueError("at least one shard")
    key = F.coalesce(key.cast("long"), F.lit(0).cast("long"))
    start = F.struct(
        F.struct(F.shiftrightunsigned(key, 32).alias("high"), key.bitwiseAND(F.lit(_MASK)).alias("low")).alias("state"),
        F.lit(-1).cast("long").alias("at"),
        F.lit(0).cast("long").alias("next"),
    )

    def step(acc: Column, _: Column) -> Column:
        state = _advance(acc["state"])
        reach = F.floor((acc["next"] + 1).cast("double") * (F.lit(RANGE) / (F.shiftright(state["high"], 1) + 1).cast("double"))).cast("long")
        moved = F.struct(state.alias("state"), acc["next"].alias("at"), reach.alias("next"))
        return F.when(acc["next"] < F.lit(shards), moved).otherwise(acc)

    return F.aggregate(F.sequence(F.lit(1), F.lit(shards)), start, step, lambda acc: acc["at"].cast("int"))


def shard_documents(df: DataFrame, shards: int, id_column: str = "doc_id", text_column: str = "text") -> DataFrame:
    """doc_id, size, text_crc32, law, shard, slot and grown_shard (the shard among one more) of each row.

    Only ids, sizes and checksums are shuffled, for the slots; texts stay where they were read.
    """
    rows = df.select(F.col(id_column).alias("doc_id"), F.coalesce(F.col(text_column), F.lit("")).alias("text"))
    dealt = rows.select(
        "doc_id",
        (F.octet_length("text") + 1).cast("long").alias("size"),
        F.crc32("text").alias("text_crc32"),
        F.lit("key").alias("law"),
        jump_shard(F.col("doc_id"), shards).alias("shard"),
        jump_shard(F.col("doc_id"), shards + 1).alias("grown_shard"),
    )
    return common.slots(dealt, "shard", ["doc_id", "text_crc32", "size"]).select("doc_id", "size", "text_crc32", "law", "shard", "slot", "grown_shard")


def op4_sharding(spark, sf_dir: str) -> DataFrame:
    return shard_documents(common.table(spark, sf_dir, "documents"), 8)
