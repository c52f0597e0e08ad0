"""Exact duplicates by progressive refinement: length, then a hash of the prefix, then a hash of the whole.

Each level only looks at rows that some other row still matches. What survives a level is kept as a
bitmap over 2**bits hash slots, some sixteen for each row up to 2**MOST_BITS, so the broadcast is bounded
whatever the input, and no text is ever shuffled: a slot collision costs one needless hash and changes no result.
"""

from __future__ import annotations

from collections.abc import Sequence

from pyspark.sql import Column, DataFrame
from pyspark.sql import functions as F

from pathlake.llm.common import ascii_lower, materialise

MOST_BITS = 30  # 128 MB at most; beyond some 10**9 rows more of them share slots and are hashed in vain


def slot_bits(rows: int) -> int:
    return min(MOST_BITS, max(16, (16 * rows).bit_length()))


def _slot(bits: int, *keys: Column) -> Column:
    return F.pmod(F.xxhash64(*keys), F.lit(1 << bits)) + 1


def _repeated_slots(df: DataFrame, slot: Column) -> DataFrame:
    """(bucket, bitmap) of the slots that two or more rows share: at most 2**bits / 32768 rows of 4 KB."""
    twice = df.select(slot.alias("slot")).where("slot is not null").groupBy("slot").count().where("count > 1")
    return twice.groupBy(F.bitmap_bucket_number("slot").alias("_bucket")).agg(
        F.bitmap_construct_agg(F.bitmap_bit_position("slot")).alias("_bitmap")
    )


def _bit(bitmap: Column, position: Column) -> Column:
    byte = F.conv(F.hex(F.substring(bitmap, (position / 8).cast("int") + 1, F.lit(1))), 16, 10).cast("int")
    return (F.coalesce(byte, F.lit(0)).bitwiseAND(F.call_function("shiftleft", F.lit(1), F.pmod(position, F.lit(8)).cast("int")))) != 0


def _mark(df: DataFrame, slots: DataFrame, slot: Column, name: str) -> DataFrame:
    """Adds a boolean: does the row's slot hold another row? The broadcast side is bounded by 2**bits bits."""
    return (
        df.withColumn("_slot", slot)
        .withColumn("_bucket", F.bitmap_bucket_number("_slot"))
        .join(F.broadcast(slots), "_bucket", "left")
        .withColumn(name, F.coalesce(_bit(F.col("_bitmap"), F.bitmap_bit_position("_slot")), F.lit(False)))
        .drop("_slot", "_bucket", "_bitmap")
    )


def exact_duplicates(
    docs: DataFrame,
    id_col: str = "doc_id",
    text_col: str = "text",
    carry: Sequence[Column] = (),
    prefix_chars: int = 256,
    bits: int | None = None,
) -> DataFrame:
    """One row per input row: id, the carried columns, keep_id, group_size and kept.

    Texts are equal when identical after lower-casing A-Z; null counts as empty. Of equal texts the row
    with the largest id stays; a null id never wins over another. Rows that repeat both id and text
    all count in group_size and are all kept if their id wins. An empty table gives an empty result;
    other columns of the input are ignored.
    """
    bits = slot_bits(docs.count()) if bits is None else bits
    body = F.coalesce(F.col(text_col), F.lit(""))
    base = docs.select(F.col(id_col).alias("_id"), body.alias("_text"), F.octet_length(body).alias("_len"), *carry)
    text, length = F.col("_text"), F.col("_len")
    head = ascii_lower(F.substring(text, 1, prefix_chars))

    by_length = _repeated_slots(docs.select(F.octet_length(body).alias("_len")), _slot(bits, length))
    level1 = _mark(base, by_length, _slot(bits, length), "_more1")
    prefix_slot = F.when(F.col("_more1"), _slot(bits, length, head))
    by_prefix = _repeated_slots(level1, prefix_slot)
    level2 = _mark(level1, by_prefix, prefix_slot, "_more2")
    names = [c for c in level2.columns if c not in ("_text", "_more1", "_more2")]
    full = F.when(F.col("_more2"), F.unhex(F.sha2(ascii_lower(text), 256)))
    rows = materialise(level2.select(*names, full.alias("_full")), "exact")

    groups = (
        rows.where("_full is not null")
        .groupBy("_len", "_full")
        .agg(F.max("_id").alias("_keep"), F.count(F.lit(1)).alias("_size"))
        .where("_size > 1")
        .select(F.col("_full").alias("_key"), F.col("_len").alias("_glen"), "_keep", "_size")
    )
    groups = materialise(groups, "exact-groups")  # else the join would take over the grouping's deal, which can't be split for a hot group
    # a row without a full hash gets a key of its own, so unmatched rows don't meet in one task
    keyed = rows.withColumn("_key", F.coalesce("_full", F.encode(F.concat_ws(":", F.lit("alone"), F.xxhash64("_id", "_len").cast("string")), "UTF-8")))
    out = keyed.join(groups, (keyed["_key"] == groups["_key"]) & (keyed["_len"] == groups["_glen"]), "left")
    keep = F.when(F.col("_size").isNull(), F.col("_id")).otherwise(F.col("_keep"))
    extra = [c for c in names if c not in ("_id", "_len")]
    return out.select(
        F.col("_id").alias(id_col),
        *extra,
        keep.alias("keep_id"),
        F.coalesce("_size", F.lit(1)).cast("long").alias("group_size"),
        F.col("_id").eqNullSafe(keep).alias("kept"),
    )
