"""Operator 5: sharding by jump consistent hashing, in DataFrame functions only.

A key's jumps are a walk over growing shard counts: from shard b it next moves
when the count first exceeds (b + 1) / r, for the next r of the key's own random
stream. The shard is the last stop below the count, so a further shard takes
rows only into itself, and no ring table is kept. The stream is a multiplicative
congruential generator modulo 2**31 - 1, seeded from the MD5 of the key, which
any SQL engine can repeat.
"""

from __future__ import annotations

from pyspark.sql import Column, DataFrame, SparkSession
from pyspark.sql import Window as W
from pyspark.sql import functions as F

from tandem.llm.common import table

_MODULUS = (1 << 31) - 1
_MULTIPLIER = 48271
#: Sub-blocks of each shard that number their rows apart, so that no task must
#: sort a whole shard; their offsets come from a table of shards x blocks rows.
BLOCKS = 64
SHARDS = 40


def _seed(key: Column) -> Column:
    digest = F.md5(F.coalesce(key.cast("string"), F.lit("null")).cast("binary"))
    return F.conv(F.substring(digest, 1, 12), 16, 10).cast("long") % (_MODULUS - 1) + 1


def jump_shard(key: Column, shards: int) -> Column:
    """Shard 0 .. shards - 1 of a key (null is a key like others). At most
    `shards` steps; a walk that has passed the count just stands still."""
    if shards < 1:
        raise ValueError("at least one shard")
    start = F.struct(F.lit(0).cast("long").alias("b"), F.lit(0).cast("long").alias("j"), _seed(key).alias("x"))

    def step(state: Column, _: Column) -> Column:
        x = state["x"] * _MULTIPLIER % _MODULUS
        done = state["j"] >= shards
        return F.struct(
            F.when(done, state["b"]).otherwise(state["j"]).alias("b"),
            F.when(done, state["j"]).otherwise(F.floor((state["j"] + 1) * F.lit(_MODULUS).cast("double") / x)).alias("j"),
            x.alias("x"),
        )

    return F.aggregate(F.sequence(F.lit(1), F.lit(shards)), start, step, lambda s: s["b"].cast("int"))


def _block() -> Column:
    """The sub-block of a row: its text's checksum spreads documents, its id the
    copies of one text."""
    return ((F.pmod(F.coalesce("doc_id", F.lit(0)), F.lit(BLOCKS)) + F.col("text_crc32")) % BLOCKS).cast("int")


def shard_rows(docs: DataFrame, shards: int = SHARDS, id_col: str = "doc_id", text_col: str = "text") -> DataFrame:
    """doc_id, size, text_crc32, law, shard, slot, grown_shard of every row, under
    the law `key`: the id and the shard count alone decide. Slots count from 0
    without gaps in each shard. A null text has no bytes; a null id is a key of
    its own; repeated rows share a shard and get a slot each."""
    text = F.coalesce(F.col(text_col), F.lit(""))
    rows = docs.select(
        F.col(id_col).cast("long").alias("doc_id"),
        (F.octet_length(text).cast("long") + 16).alias("size"),
        F.crc32(text.cast("binary")).alias("text_crc32"),
    )
    key = F.col("doc_id")
    rows = rows.withColumns({"shard": jump_shard(key, shards), "grown_shard": jump_shard(key, shards + 1), "block": _block()})
    counts = rows.groupBy("shard", "block").agg(F.count(F.lit(1)).alias("n"))
    before = W.partitionBy("shard").orderBy("block").rowsBetween(W.unboundedPreceding, -1)
    # shards * BLOCKS rows at most, whatever the input
    offsets = counts.select("shard", "block", F.coalesce(F.sum("n").over(before), F.lit(0)).alias("base"))
    inside = W.partitionBy("shard", "block").orderBy("doc_id", "size", "text_crc32")
    numbered = rows.withColumn("place", F.row_number().over(inside)).join(F.broadcast(offsets), ["shard", "block"])
    return numbered.select("doc_id", "size", "text_crc32", F.lit("key").alias("law"), "shard", (F.col("base") + F.col("place") - 1).alias("slot"), "grown_shard")


def op5_sharding(spark: SparkSession, sf_dir: str) -> DataFrame:
    return shard_rows(table(spark, sf_dir, "documents"))


#: One walk of a key, up to the grown count, gives both shards: its last stops
#: below either count. The checksum goes byte by byte through a table of 256.
OP5_SQL = f"""
WITH RECURSIVE bits AS (
  SELECT i AS n, 0 AS s, i::BIGINT AS c FROM range(256) t(i)
  UNION ALL
  SELECT n, s + 1, CASE WHEN c % 2 = 1 THEN xor(c >> 1, 3988292384) ELSE c >> 1 END FROM bits WHERE s < 8),
lut AS (SELECT list(c ORDER BY n) AS t FROM bits WHERE s = 8),
bytes AS (
  SELECT doc_id, strlen(coalesce(text, ''))::BIGINT + 16 AS size,
         list_transform(regexp_extract_all(hex(encode(coalesce(text, ''))), '..'), lambda h: ('0x' || h)::BIGINT) AS b
  FROM documents),
docs AS (
  SELECT doc_id, size, xor(CASE WHEN len(b) = 0 THEN 4294967295 ELSE list_reduce(b, lambda c, x: xor(c >> 8, t[(xor(c, x) & 255) + 1]), 4294967295::BIGINT) END, 4294967295)::BIGINT AS text_crc32
  FROM bytes, lut),
walk AS (
  SELECT DISTINCT coalesce(doc_id::VARCHAR, 'null') AS key, 0::BIGINT AS stop,
         ('0x' || substr(md5(coalesce(doc_id::VARCHAR, 'null')), 1, 12))::BIGINT % {_MODULUS - 1} + 1 AS x
  FROM documents
  UNION ALL
  SELECT key, floor((stop + 1)::DOUBLE * {_MODULUS}::DOUBLE / (x * {_MULTIPLIER} % {_MODULUS})::DOUBLE)::BIGINT, x * {_MULTIPLIER} % {_MODULUS}
  FROM walk WHERE stop < {SHARDS + 1}),
placed AS (SELECT key, max(stop) FILTER (WHERE stop < {SHARDS}) AS shard, max(stop) FILTER (WHERE stop <= {SHARDS}) AS grown FROM walk GROUP BY key)
SELECT doc_id, size, text_crc32, 'key' AS law, shard::INT AS shard,
       row_number() OVER (PARTITION BY shard ORDER BY ((coalesce(doc_id, 0) % {BLOCKS} + {BLOCKS}) % {BLOCKS} + text_crc32) % {BLOCKS}, doc_id NULLS FIRST, size, text_crc32) - 1 AS slot,
       grown::INT AS grown_shard
FROM docs JOIN placed ON key = coalesce(doc_id::VARCHAR, 'null')
"""
