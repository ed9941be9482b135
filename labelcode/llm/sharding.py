"""Shards by jump consistent hashing, in SQL expressions only.

A document's shard depends on its id and the number of shards alone. With one shard more, a
document either stays or moves to the new shard, and about one in (shards + 1) moves. There
is no ring and no table, hence no shuffle to place a row.

Edge cases: a null id is keyed as 0; an id that is not a whole number by xxhash64 of its text; equal ids
share a shard; an empty table gives an empty table; result columns replace input columns of
the same name. Null text has zero bytes and crc 0.
"""

from __future__ import annotations

from pyspark.sql import Column, DataFrame, Window
from pyspark.sql import functions as F

from .common import fresh, with_results, written

#: Fixed value: the multiplier of the published generator of jump hashing.
MULTIPLIER = 2862933555777941757
LOW32 = (1 << 32) - 1
#: A key makes about ln(shards) jumps. More than this many for up to a million shards has a chance below 1e-60.
MOST_JUMPS = 128
#: Rows of running sums up to which they are broadcast.
MOST_BROADCAST = 1 << 20


def _next_state(hi: Column, lo: Column) -> tuple[Column, Column]:
    """state * MULTIPLIER + 1 modulo 2^64 on two halves of 32 bits, free of signed overflow."""
    m_hi, m1, m0 = MULTIPLIER >> 32, (MULTIPLIER >> 16) & 0xFFFF, MULTIPLIER & 0xFFFF
    t0, t1 = lo * m0, lo * m1
    low = t0.bitwiseAND(LOW32) + F.shiftleft(t1.bitwiseAND(0xFFFF), 16) + 1
    high = (
        F.shiftright(t0, 32) + F.shiftright(t1, 16) + F.shiftright(low, 32) + hi * m0
        + F.shiftleft((hi * m1).bitwiseAND(0xFFFF), 16) + (lo * m_hi).bitwiseAND(LOW32)
    )
    return high.bitwiseAND(LOW32), low.bitwiseAND(LOW32)


def jump_shards(key: Column, n_shards: int) -> Column:
    """struct(shard, grown_shard): the key's shard among ``n_shards`` and among one more."""
    long = lambda x: F.lit(x).cast("long")
    start = F.struct(
        F.shiftrightunsigned(key, 32).alias("hi"), key.bitwiseAND(LOW32).alias("lo"),
        long(0).alias("at"), long(0).alias("shard"), long(0).alias("grown"),
    )

    def jump(s: Column, _: Column) -> Column:
        hi, lo = _next_state(s["hi"], s["lo"])
        draw = F.shiftright(hi, 1) + 1
        to = F.floor((s["at"] + 1) * (F.lit(float(1 << 31)) / draw)).cast("long")
        moved = F.struct(
            hi.alias("hi"), lo.alias("lo"), to.alias("at"),
            F.when(to < n_shards, to).otherwise(s["shard"]).alias("shard"),
            F.when(to <= n_shards, to).otherwise(s["grown"]).alias("grown"),
        )
        return F.when(s["at"] > n_shards, s).otherwise(moved)

    steps = min(n_shards + 2, MOST_JUMPS)
    done = F.aggregate(F.sequence(F.lit(1), F.lit(steps)), start, jump)
    return F.transform(F.array(done), lambda s: F.when(
        s["at"] > n_shards, F.struct(s["shard"].cast("int").alias("shard"), s["grown"].cast("int").alias("grown_shard"))
    ).otherwise(F.raise_error(F.lit("more jumps than MOST_JUMPS"))))[0]


def shard_key(docs: DataFrame, key: str) -> Column:
    whole = dict(docs.dtypes)[key] in ("bigint", "int", "smallint", "tinyint")
    col = F.col(f"`{key}`")
    return F.coalesce(col.cast("long") if whole else F.xxhash64(col.cast("string")), F.lit(0).cast("long"))


def assign_shards(docs: DataFrame, n_shards: int = 8, key: str = "doc_id") -> DataFrame:
    """Input columns plus ``shard`` and ``grown_shard``; a projection, so nothing moves."""
    own = fresh(docs, "placed")
    placed = docs.withColumn(own, jump_shards(shard_key(docs, key), n_shards))
    return with_results(placed, {"shard": F.col(own)["shard"], "grown_shard": F.col(own)["grown_shard"]}).drop(own)


def number_slots(placed: DataFrame, n_shards: int, parts: int = 1024) -> DataFrame:
    """Adds ``slot``, 0, 1, 2 ... within each shard.

    A shard is numbered in ``parts`` hash parts at once: a count for each part, running sums
    of those counts (shards * parts rows of some 30 bytes; the number is checked before they are broadcast),
    and row numbers within a part.
    ``placed`` has doc_id, size, text_crc32 and shard and should be cheap to read twice.
    """
    cut = placed.withColumn("_part", F.pmod(F.xxhash64("doc_id", "size", "text_crc32"), F.lit(parts)).cast("int"))
    before = Window.partitionBy("shard").orderBy("_part").rowsBetween(Window.unboundedPreceding, -1)
    bases = (
        cut.groupBy("shard", "_part").agg(F.count("*").alias("_n"))
        .select("shard", "_part", F.coalesce(F.sum("_n").over(before), F.lit(0)).alias("_base"))
    )
    within = Window.partitionBy("shard", "_part").orderBy("doc_id", "size", "text_crc32")
    numbered = cut.withColumn("_row", F.row_number().over(within))
    return (
        numbered.join(F.broadcast(bases) if n_shards * parts <= MOST_BROADCAST else bases, ["shard", "_part"])
        .withColumn("slot", (F.col("_base") + F.col("_row") - 1).cast("long")).drop("_part", "_row", "_base")
    )


def layout(docs: DataFrame, n_shards: int = 8) -> DataFrame:
    """One row per document: where it goes and at which slot. Texts are read once and never shuffled."""
    text = F.coalesce(F.col("text"), F.lit(""))
    narrow = docs.select("doc_id", (F.octet_length(text).cast("long") + 1).alias("size"), F.crc32(text).alias("text_crc32"))
    placed = written(assign_shards(narrow, n_shards))
    return number_slots(placed, n_shards).select("doc_id", "size", "text_crc32", F.lit("key").alias("law"), "shard", "slot", "grown_shard")
