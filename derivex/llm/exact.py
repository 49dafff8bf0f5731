"""Exact dedup by progressive refinement: length, then a hash of the prefix, then the full hash.

Texts are equal when their bytes are equal; null counts as the empty text.  Of equal texts the row with the largest
doc_id stays.  Defined results: rows that repeat a doc_id belong to the group like any other row, and all rows that
carry the largest doc_id are marked kept; a null doc_id is smaller than every other; empty tables give empty results;
further columns are ignored.
"""

from __future__ import annotations

from pyspark.sql import Column, DataFrame
from pyspark.sql import functions as F

from derivex.llm.common import stash

PREFIX_CHARS = 64
#: Size of the bitmap of surviving (length, prefix) classes.  It is fixed, so it can be a literal in the plan at any input
#: size; classes that share a bit only cost a full hash that refinement would have spared.
BITMAP_BITS = 1 << 20
SALTS = 16
_BUCKET = 32768  # bits in one block of Spark's bitmap functions


def _text() -> Column:
    return F.coalesce(F.col("text").cast("string"), F.lit(""))


def _length() -> Column:
    return F.octet_length(_text()).cast("long")


def _prefix() -> Column:
    return F.xxhash64(F.substring(_text(), 1, PREFIX_CHARS))


def _keys(docs: DataFrame) -> DataFrame:
    return docs.select(F.col("doc_id").cast("long").alias("doc_id"), _text().alias("text")).select("doc_id", "text", _length().alias("len"), _prefix().alias("prefix"))


def _slot(length: Column, prefix: Column) -> Column:
    """1 to BITMAP_BITS: Spark's buckets are numbered from 1 for positive numbers, while 0 has a bucket of its own."""
    return F.pmod(F.xxhash64(length, prefix), F.lit(BITMAP_BITS)) + 1


def survivors_bitmap(docs: DataFrame) -> bytearray:
    """Bits of the (length, prefix) classes that two or more rows share.  Reads lengths first and prefixes only of shared lengths."""
    keys = _keys(docs).groupBy("len", "prefix").count()
    shared = keys.groupBy("len").agg(F.sum("count").alias("n")).where("n > 1").select("len")
    alive = keys.where("count > 1").join(shared, "len", "left_semi").select(_slot(F.col("len"), F.col("prefix")).alias("slot"))
    rows = alive.groupBy(F.bitmap_bucket_number("slot").alias("bucket")).agg(F.bitmap_construct_agg(F.bitmap_bit_position("slot")).alias("bits")).collect()
    out = bytearray(BITMAP_BITS // 8)  # at most BITMAP_BITS / 32768 rows of 4 KB
    for bucket, bits in rows:
        out[(bucket - 1) * (_BUCKET // 8) : bucket * (_BUCKET // 8)] = bits
    return out


def _alive(bitmap: bytearray, length: Column, prefix: Column) -> Column:
    """Is the row's class set in the bitmap?  Bit positions follow bitmap_bucket_number and bitmap_bit_position."""
    if not any(bitmap):
        return F.lit(False)
    slot = _slot(length, prefix)
    place = (F.bitmap_bucket_number(slot) - 1) * _BUCKET + F.bitmap_bit_position(slot)
    byte = F.conv(F.hex(F.substring(F.lit(bytes(bitmap)), (F.floor(place / 8) + 1).cast("int"), F.lit(1))), 16, 10).cast("int")
    return F.call_function("shiftright", byte, F.pmod(place, F.lit(8)).cast("int")).bitwiseAND(1) == 1


def exact_groups(docs: DataFrame, digest_all: bool = False, bitmap: bytearray | None = None) -> DataFrame:
    """One row per row of ``docs``: doc_id, keep_id, group_size, kept, full_hash.

    full_hash is null where refinement proved the text unique without reading it, unless ``digest_all`` asks for it.
    Copies of one text may hold a third of all rows: groups are pre-aggregated before the shuffle, and the way back to the
    rows goes over (hash, salt), so no task gets all rows of a group.
    """
    alive = _alive(survivors_bitmap(docs) if bitmap is None else bitmap, F.col("len"), F.col("prefix"))
    hashed = stash(_keys(docs).select("doc_id", "len", alive.alias("alive"), (F.sha2("text", 256) if digest_all else F.when(alive, F.sha2("text", 256))).alias("full_hash")))
    groups = hashed.where("alive").groupBy("len", "full_hash").agg(F.max("doc_id").alias("keep_id"), F.count("*").alias("group_size")).where("group_size > 1")
    spread = groups.withColumn("salt", F.explode(F.sequence(F.lit(0), F.lit(SALTS - 1))))
    salted = hashed.withColumn("salt", F.when(F.col("alive"), F.pmod(F.xxhash64("doc_id"), F.lit(SALTS)).cast("int")))
    joined = salted.alias("d").join(spread.alias("g"), ["len", "full_hash", "salt"], "left")
    size = F.coalesce("group_size", F.lit(1))
    return joined.select("doc_id", F.when(size > 1, F.col("keep_id")).otherwise(F.col("doc_id")).alias("keep_id"), size.cast("long").alias("group_size"),
                         ((size == 1) | F.col("doc_id").eqNullSafe(F.col("keep_id"))).alias("kept"), "full_hash")


def keep_one(docs: DataFrame) -> DataFrame:
    """The rows of ``docs`` that stay: of equal texts one row, the one with the largest doc_id.

    Whole rows are only read once more: dropped doc_ids of repeated texts are removed by an anti join on doc_id.  Rows that
    repeat both doc_id and text are left in one copy.
    """
    bitmap = survivors_bitmap(docs)
    groups = exact_groups(docs, bitmap=bitmap)
    dropped = groups.where(~F.col("kept")).select(F.col("doc_id").alias("__gone"), "full_hash")
    twice = groups.where("kept and group_size > 1").groupBy("doc_id", "full_hash").count().where("count > 1")
    # texts that refinement proved unique are not hashed here either; without a hash they match nothing and stay
    marked = docs.withColumn("__hash", F.when(_alive(bitmap, _length(), _prefix()), F.sha2(_text(), 256)))
    left = marked.join(dropped, F.col("doc_id").eqNullSafe(F.col("__gone")) & (F.col("__hash") == F.col("full_hash")), "left_anti")
    if twice.isEmpty():
        return left.select(*docs.columns)
    again = twice.select(F.col("doc_id").alias("__id"), F.col("full_hash").alias("__full"))
    single = left.join(again, F.col("doc_id").eqNullSafe(F.col("__id")) & (F.col("__hash") == F.col("__full")), "left_anti")
    doubled = left.join(again, F.col("doc_id").eqNullSafe(F.col("__id")) & (F.col("__hash") == F.col("__full")), "left_semi")
    return single.select(*docs.columns).unionByName(doubled.dropDuplicates(["doc_id", "__hash"]).select(*docs.columns))
