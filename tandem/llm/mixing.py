"""Operator 2: mixing sources to target weights, in DataFrame functions only.

Targets fill like water: each source gets words in proportion to its weight
until it reaches its cap, and what it can't hold goes to the others. The mix is
dealt in blocks of equal numbers of words: Sainte-Lague apportionment gives each
source whole blocks by highest quotients, then splits a source's blocks among
its shards in the same way. In each shard the documents stand in a seeded order,
and the shard's blocks are the first words of that sequence, wrapping round when
a source is taken more than once.
"""

from __future__ import annotations

from pyspark.sql import Column, DataFrame, SparkSession
from pyspark.sql import Window as W
from pyspark.sql import functions as F

from tandem.llm.common import WORD_PATTERN, table
from tandem.sources.scratch import Scratch

#: Words to a block.
BLOCK = 128
#: Documents to a shard, about; the number of shards grows with the input.
SHARD_ROWS = 25_000
LEAST_SHARDS = 8
SEED = "mix"


def _digest(doc_id: Column, seed: str, at: int) -> Column:
    text = F.concat(F.lit(seed + ":"), F.coalesce(doc_id.cast("string"), F.lit("null")))
    return F.conv(F.substring(F.md5(text.cast("binary")), at, 12), 16, 10).cast("long")


def sainte_lague(rows: DataFrame, group: list[str], weight: str, seats: str, order: list[str], out: str) -> DataFrame:
    """rows with a column of seats: within each group, `seats` (equal in its rows)
    go one by one to the highest quotient weight / (2k + 1), k the seats so far;
    ties in the given order. Rows of no weight get none.

    With s rows and n seats in a group, divisors total / (n -+ s/2) give a sure
    number of seats and an upper one that differ by about two a row, so only
    that many quotients are ranked, whatever the number of seats."""
    g = W.partitionBy(*group)
    n, s, total = F.col(seats), F.sum((F.col(weight) > 0).cast("long")).over(g), F.sum(F.col(weight).cast("double")).over(g)
    share = F.when(total > 0, F.col(weight) / total).otherwise(0.0)
    sure = F.floor(share * F.greatest(n - s / 2.0 - 0.001, F.lit(0.0)) + 0.499999)
    most = F.floor(share * (n + s / 2.0 + 0.001) + 0.500001) + 1
    spans = rows.withColumn("_sure", F.when(F.col(weight) > 0, sure).otherwise(0)).withColumn("_most", F.when(F.col(weight) > 0, most).otherwise(0))
    spans = spans.withColumn("_open", n - F.sum("_sure").over(g))
    key = [*group, *order]
    tries = spans.filter("_most > _sure").select(*key, weight, "_open", F.explode(F.sequence("_sure", F.col("_most") - 1)).alias("_k"))
    quotient = F.col(weight) / (2.0 * F.col("_k") + 1.0)
    won = tries.withColumn("_rank", F.row_number().over(W.partitionBy(*group).orderBy(quotient.desc(), *order, "_k"))).filter("_rank <= _open")
    extra = won.groupBy(*key).agg(F.count(F.lit(1)).alias("_extra"))
    return spans.join(extra, key, "left").withColumn(out, F.col("_sure") + F.coalesce("_extra", F.lit(0))).drop("_sure", "_most", "_open", "_extra")


def source_targets(sizes: DataFrame) -> DataFrame:
    """One row per source of (source, size): pos, source_size, total, target. The
    weights 5, 2, 1 repeat in code-point order, null last; the targets add up to
    1.5 times all sizes and none exceeds twice its source's."""
    sources = sizes.groupBy("source").agg(F.sum("size").alias("source_size"))
    everything = W.partitionBy()  # one row per source, not per document
    by_name = W.orderBy(F.col("source").asc_nulls_last())
    sources = sources.withColumn("pos", F.row_number().over(by_name).cast("long")).withColumn("total", F.sum("source_size").over(everything))
    weight = F.when(F.col("pos") % 3 == 1, 5).when(F.col("pos") % 3 == 2, 2).otherwise(1)
    sources = sources.withColumn("weight", weight.cast("long"))
    filled = W.orderBy(F.col("source_size") / F.col("weight"), "pos").rowsBetween(W.unboundedPreceding, W.currentRow)
    wide = "decimal(38,0)"
    capped = F.sum(2 * F.col("source_size")).over(filled).cast(wide)
    rest = (F.sum("weight").over(everything) - F.sum("weight").over(filled)).cast(wide)
    # the level at which this source fills up costs no more than there is (all times 2)
    full = 2 * capped * F.col("weight") + 4 * F.col("source_size") * rest <= 3 * F.col("total") * F.col("weight")
    sources = sources.withColumn("full", full)
    held = F.sum(F.when(F.col("full"), 2 * F.col("source_size")).otherwise(0)).over(everything)
    open_weight = F.sum(F.when(~F.col("full"), F.col("weight")).otherwise(0)).over(everything)
    level = F.col("weight") * (3 * F.col("total") - 2 * held).cast("double") / (2.0 * open_weight)
    target = F.when(F.col("full"), 2.0 * F.col("source_size")).otherwise(level)
    return sources.select("source", "pos", "source_size", "total", target.alias("target"))


def mix(docs: DataFrame, id_col: str = "doc_id", text_col: str = "text", source_col: str = "source", block: int = BLOCK, seed: str = SEED, row_col: str | None = None) -> DataFrame:
    """doc_id, size, source_size, target, taken of every row. size counts words
    (null text: 0); taken is the number of its words that the mix takes, repeats
    counted, at most twice its size. A null source is a source of its own, last;
    a null id is ordered like others; repeated rows count each; with no words at
    all nothing is taken; an empty table gives no rows. row_col, a column that tells
    rows of equal ids apart, comes out as it is, last."""
    kept = [] if row_col is None else [row_col]
    spark = docs.sparkSession
    scratch = Scratch(spark, "mixing")
    shards = max(LEAST_SHARDS, -(-docs.count() // SHARD_ROWS))
    doc_id = F.col(id_col).cast("long")
    sizes = scratch.keep(
        docs.select(
            doc_id.alias("doc_id"),
            F.col(source_col).cast("string").alias("source"),
            F.coalesce(F.regexp_count(text_col, F.lit(WORD_PATTERN)), F.lit(0)).cast("long").alias("size"),
            (_digest(doc_id, seed, 1) % shards).alias("shard"),
            _digest(doc_id, seed, 17).alias("place"),
            *kept,
        )
    )
    targets = source_targets(sizes)
    blocks = targets.withColumn("all", F.lit(1)).withColumn("blocks", F.floor(1.5 * F.col("total") / block + 0.5))
    blocks = sainte_lague(blocks, ["all"], "target", "blocks", ["pos"], "source_blocks").drop("all", "blocks")
    cells = sizes.groupBy("source", "shard").agg(F.sum("size").alias("cell_size"))
    cells = cells.join(blocks, cells["source"].eqNullSafe(blocks["source"])).drop(blocks["source"])
    cells = sainte_lague(cells, ["pos"], "cell_size", "source_blocks", ["shard"], "cell_blocks")
    quota = F.least(F.col("cell_blocks") * block, 2 * F.col("cell_size"))
    cells = cells.select(F.col("source").alias("s"), F.col("shard").alias("h"), "source_size", "target", "cell_size", quota.alias("quota"))
    rows = sizes.join(cells, sizes["source"].eqNullSafe(F.col("s")) & (sizes["shard"] == F.col("h")))
    before = F.coalesce(F.sum("size").over(W.partitionBy("s", "h").orderBy("place", "doc_id", "size", *kept).rowsBetween(W.unboundedPreceding, -1)), F.lit(0))
    passes = F.when(F.col("cell_size") > 0, F.floor(F.col("quota") / F.col("cell_size"))).otherwise(0)
    rows = rows.withColumns({"before": before, "passes": passes})
    left = F.col("quota") - F.col("passes") * F.col("cell_size") - F.col("before")
    taken = F.col("passes") * F.col("size") + F.greatest(F.lit(0), F.least(F.col("size"), left))
    return rows.select("doc_id", "size", "source_size", "target", taken.cast("long").alias("taken"), *kept)


def op2_mixing(spark: SparkSession, sf_dir: str) -> DataFrame:
    return mix(table(spark, sf_dir, "documents"))


OP2_SQL = rf"""
WITH docs AS (
  SELECT doc_id, source, coalesce(len(regexp_extract_all(text, '{WORD_PATTERN}')), 0)::BIGINT AS size,
         md5('{SEED}:' || coalesce(doc_id::VARCHAR, 'null')) AS digest
  FROM documents),
sizes AS (
  SELECT doc_id, source, size,
         ('0x' || substr(digest, 1, 12))::BIGINT % greatest({LEAST_SHARDS}, (SELECT ceil(count(*) / {SHARD_ROWS})::BIGINT FROM documents)) AS shard,
         ('0x' || substr(digest, 17, 12))::BIGINT AS place
  FROM docs),
named AS (
  SELECT source, sum(size)::HUGEINT AS source_size, sum(sum(size)) OVER ()::HUGEINT AS total,
         row_number() OVER (ORDER BY source ASC NULLS LAST) AS pos
  FROM sizes GROUP BY source),
weighed AS (SELECT *, CASE pos % 3 WHEN 1 THEN 5 WHEN 2 THEN 2 ELSE 1 END AS weight FROM named),
filled AS (
  SELECT *, sum(2 * source_size) OVER f AS capped, sum(weight) OVER () - sum(weight) OVER f AS rest
  FROM weighed WINDOW f AS (ORDER BY source_size::DOUBLE / weight, pos ROWS UNBOUNDED PRECEDING)),
marked AS (SELECT *, 2 * capped * weight + 4 * source_size * rest <= 3 * total * weight AS fl FROM filled),
targets AS (
  SELECT source, pos, source_size, total,
         CASE WHEN fl THEN 2.0::DOUBLE * source_size::DOUBLE
              ELSE weight::DOUBLE * (3 * total - 2 * sum(CASE WHEN fl THEN 2 * source_size ELSE 0 END) OVER ())::DOUBLE
                   / (2.0::DOUBLE * (sum(CASE WHEN fl THEN 0 ELSE weight END) OVER ())::DOUBLE) END AS target
  FROM marked),
quotients AS (
  SELECT pos, t.target / (2.0::DOUBLE * k + 1.0::DOUBLE) AS q, floor(1.5::DOUBLE * total::DOUBLE / {BLOCK} + 0.5)::BIGINT AS blocks, k
  FROM targets t, unnest(generate_series(0::BIGINT, (t.target / {BLOCK} * 1.1 + 20)::BIGINT)) AS u(k) WHERE t.target > 0),
awarded AS (SELECT pos, blocks, row_number() OVER (ORDER BY q DESC, pos, k) AS r FROM quotients),
source_blocks AS (SELECT pos, count(*) AS n FROM awarded WHERE r <= blocks GROUP BY pos),
cells AS (
  SELECT s.source, s.shard, t.pos, t.source_size, t.target, sum(s.size)::BIGINT AS cell_size, coalesce(any_value(b.n), 0) AS n
  FROM sizes s JOIN targets t ON s.source IS NOT DISTINCT FROM t.source LEFT JOIN source_blocks b ON b.pos = t.pos
  GROUP BY s.source, s.shard, t.pos, t.source_size, t.target),
cell_quotients AS (
  SELECT pos, shard, n, k, cell_size::DOUBLE / (2.0::DOUBLE * k + 1.0::DOUBLE) AS q
  FROM cells, unnest(generate_series(0::BIGINT, n)) AS u(k) WHERE cell_size > 0),
cell_awarded AS (SELECT pos, shard, n, row_number() OVER (PARTITION BY pos ORDER BY q DESC, shard, k) AS r FROM cell_quotients),
cell_blocks AS (SELECT pos, shard, count(*) AS m FROM cell_awarded WHERE r <= n GROUP BY pos, shard),
quotas AS (
  SELECT c.*, least(coalesce(b.m, 0) * {BLOCK}, 2 * cell_size) AS quota FROM cells c LEFT JOIN cell_blocks b USING (pos, shard)),
placed AS (
  SELECT s.doc_id, s.size, q.source_size, q.target, q.cell_size, q.quota,
         coalesce(sum(s.size) OVER (PARTITION BY q.pos, q.shard ORDER BY s.place, s.doc_id, s.size ROWS BETWEEN UNBOUNDED PRECEDING AND 1 PRECEDING), 0) AS before,
         CASE WHEN q.cell_size > 0 THEN q.quota // q.cell_size ELSE 0 END AS passes
  FROM sizes s JOIN quotas q ON s.source IS NOT DISTINCT FROM q.source AND s.shard = q.shard)
SELECT doc_id, size, source_size::BIGINT AS source_size, target,
       (passes * size + greatest(0, least(size, quota - passes * cell_size - before)))::BIGINT AS taken
FROM placed
"""
