"""Signatures embedded in L1, hashed, and kept in z-order."""

from __future__ import annotations

import numpy as np
from pyspark.sql import Column, DataFrame
from pyspark.sql import Window as W
from pyspark.sql import functions as F

from tandem.sources.scratch import Scratch

TREES, HASHES, BITS = 4, 8, 7


def embed(cuboids: DataFrame, low: int, high: int, dims: int) -> DataFrame:
    """(item_id, sig_no, vec): the cumulative distribution at dims points from
    low on, times their spacing. L1 distances of these are distances of the
    signatures within twice the spacing; on a grid that holds all values, equal."""
    step = (high - low) / dims
    mass = F.sum("mu_num").alias("mass")
    points = [(F.sum(F.when(F.col("v") <= low + step * t, F.col("mu_num")).otherwise(0)) / F.sum("mu_num") * step).alias(f"p{t}") for t in range(dims)]
    rows = cuboids.groupBy("item_id", "sig_no").agg(mass, *points)
    return rows.select("item_id", "sig_no", F.array(*[f"p{t}" for t in range(dims)]).alias("vec"))


def coefficients(trees: int, hashes: int, dims: int, width: float, seed: int = 11) -> tuple[np.ndarray, np.ndarray]:
    """Cauchy draws (stable under L1) and offsets within a width, rounded so that
    they can stand in SQL text."""
    rng = np.random.default_rng(seed)
    return np.round(rng.standard_cauchy((trees, hashes, dims)), 4), np.round(rng.uniform(0, width, (trees, hashes)), 4)


def l1_hash(vec: Column, a: np.ndarray, b: np.ndarray, width: float) -> list[Column]:
    """floor((a . x + b) / width) for every hash of one tree, unrolled."""
    out = []
    for row, offset in zip(a, b, strict=True):
        total = F.lit(float(offset))
        for t, c in enumerate(row):
            total = total + F.lit(float(c)) * vec[t]
        out.append(F.floor(total / width).cast("long"))
    return out


def z_order(hashes: list[Column], bits: int = BITS) -> Column:
    """Hash values moved to unsigned `bits` bits (clamped at the ends), their
    bits interleaved, highest first; hashes * bits is at most 63."""
    if len(hashes) * bits > 63:
        raise ValueError("the key has 63 bits at most")
    half, top, apart = 1 << (bits - 1), (1 << bits) - 1, len(hashes)
    moved = [F.least(F.greatest(h + half, F.lit(0)), F.lit(top)).cast("long") for h in hashes]
    if bits <= apart - 1:
        # one product copies a value at every multiple of apart - 1; bit j of copy j stands at
        # apart * j and no two bits share a place, so a mask leaves the bits spread
        copies, mask = sum(1 << (apart - 1) * j for j in range(bits)), sum(1 << apart * j for j in range(bits))
        spread = [(h * F.lit(copies)).bitwiseAND(F.lit(mask)) for h in moved]
    else:
        spread = []
        for h in moved:
            wide = F.lit(0).cast("long")
            for j in range(bits):
                wide = wide.bitwiseOR(F.shiftleft(F.shiftright(h, j).bitwiseAND(F.lit(1)), apart * j))
            spread.append(wide)
    key = F.lit(0).cast("long")
    for i, s in enumerate(spread):
        key = key.bitwiseOR(F.shiftleft(s, apart - 1 - i))
    return key


def build(embedded: DataFrame, width: float, trees: int = TREES, hashes: int = HASHES, bits: int = BITS, dims: int = 20, seed: int = 11) -> DataFrame:
    """(tree, z, item_id, sig_no), range-partitioned and sorted by tree and
    key, so that the files' least and greatest keys stand for a tree's inner nodes."""
    a, b = coefficients(trees, hashes, dims, width, seed)
    # the coefficients as one literal: unrolled sums of all trees exceed what a generated method may hold
    literal = F.array(*[F.array(*[F.struct(F.array(*[F.lit(float(c)) for c in a[t, h]]).alias("a"), F.lit(float(b[t, h])).alias("b")) for h in range(hashes)]) for t in range(trees)])
    rows = embedded.select("item_id", "sig_no", "vec", F.posexplode(literal).alias("tree", "rows"))
    value = F.transform("rows", lambda r: F.floor(F.aggregate(F.zip_with(r["a"], "vec", lambda c, x: c * x), r["b"], lambda s, x: s + x) / width).cast("long"))
    rows = rows.select("tree", "item_id", "sig_no", value.alias("h"))
    rows = rows.select("tree", z_order([F.col("h")[i] for i in range(hashes)], bits).alias("z"), "item_id", "sig_no")
    return rows.repartitionByRange("tree", "z").sortWithinPartitions("tree", "z", "item_id", "sig_no")


def common_prefix(a: Column, b: Column, total_bits: int) -> Column:
    """Number of leading bits that two keys share."""
    x = a.bitwiseXOR(b)
    return F.when(x == 0, total_bits).otherwise(total_bits - F.length(F.bin(x))).cast("int")


#: Lengths of prefix by which entries meet, longest first.
STEP, WANTED = 8, 200


def prefix_candidates(queries: DataFrame, index: DataFrame, total_bits: int, wanted: int = WANTED, step: int = STEP, scratch: Scratch | None = None) -> DataFrame:
    """(query_id, item_id, prefix_len, rank): items by next-longest prefix,
    for all signatures of all queries at once.

    Entries meet a query's by equal leading bits of their tree's key, all bits first
    and `step` fewer each round, until every query has `wanted` items or no bit is
    left. prefix_len is the longest prefix that an item shares; the rank goes by the
    prefixes that its entries share with each query signature in each tree, summed
    over the signatures of both."""
    scratch = scratch or Scratch(index.sparkSession, "prefix")
    sizes = index.filter("tree = 0").groupBy("item_id").agg(F.count(F.lit(1)).alias("n"))
    asked = scratch.keep(queries.join(index, "item_id").select("query_id", F.col("item_id").alias("asked"), F.col("sig_no").alias("left_sig"), "tree", F.col("z").alias("qz")))
    many = queries.join(asked.select("query_id").distinct(), "query_id", "left_semi").count()
    for bits in range(total_bits, -1, -step):
        lead = lambda c: F.shiftright(c, total_bits - bits)  # noqa: B023, E731
        met = index.withColumn("lead", lead("z")).join(asked.withColumn("lead", lead("qz")), ["tree", "lead"]).filter("item_id <> asked")
        best = met.groupBy("query_id", "asked", "item_id", "left_sig", "tree").agg(F.max(common_prefix(F.col("z"), F.col("qz"), total_bits)).alias("p"))
        found = scratch.keep(best.groupBy("query_id", "asked", "item_id").agg(F.max("p").alias("prefix_len"), F.sum("p").alias("shared")))
        enough = found.groupBy("query_id").agg(F.count(F.lit(1)).alias("items")).filter(F.col("items") >= wanted).count()
        if enough >= many or bits < step:
            break
        scratch.drop(found)
    both = found.join(sizes, "item_id").join(sizes.select(F.col("item_id").alias("asked"), F.col("n").alias("m")), "asked")
    order = W.partitionBy("query_id").orderBy(F.desc(F.col("shared") / (F.col("n") + F.col("m"))), "item_id")
    return both.select("query_id", "item_id", "prefix_len", F.row_number().over(order).alias("rank"))


def positions(index: DataFrame, total_bits: int, lead_bits: int) -> DataFrame:
    """index with `pos`, an entry's number in its tree from 1 on. Windows are cut by
    the keys' leading bits and joined by the counts before them, so no task holds
    a whole tree."""
    led = index.withColumn("lead", F.shiftright("z", total_bits - lead_bits))
    earlier = W.partitionBy("tree").orderBy("lead").rowsBetween(W.unboundedPreceding, -1)
    blocks = led.groupBy("tree", "lead").agg(F.count(F.lit(1)).alias("n")).select("tree", "lead", F.coalesce(F.sum("n").over(earlier), F.lit(0)).alias("first"))
    within = F.row_number().over(W.partitionBy("tree", "lead").orderBy("z", "item_id", "sig_no"))
    return led.withColumn("within", within).join(F.broadcast(blocks), ["tree", "lead"]).select("tree", "z", "item_id", "sig_no", (F.col("first") + F.col("within")).alias("pos"))


def neighbours(index: DataFrame, queries: DataFrame, total_bits: int, lead_bits: int = 4, per_sig: int = 16) -> DataFrame:
    """M20, neighbour form: (query_id, item_id, prefix_len) of the items that own one
    of the `per_sig` last entries before, or first behind, any of a query's entries
    in its tree; the asked item's own entries are passed over and not counted."""
    numbered = positions(index, total_bits, lead_bits)
    asked = queries.select("query_id", "item_id").distinct().join(numbered, "item_id").select("query_id", F.col("item_id").alias("asked"), "tree", F.col("z").alias("qz"), "pos")
    own = asked.groupBy("query_id", "asked", "tree").agg(F.collect_list("pos").alias("own"))
    far = F.size("own") + per_sig
    side = lambda sign: F.slice(F.array_except(F.sequence(F.col("pos") + sign, F.col("pos") + sign * far, F.lit(sign).cast("long")), "own"), 1, per_sig)
    wanted = asked.join(own, ["query_id", "asked", "tree"]).select("query_id", "tree", "qz", F.explode(F.concat(side(-1), side(1))).alias("pos"))
    met = numbered.join(wanted, ["tree", "pos"])
    return met.groupBy("query_id", "item_id").agg(F.max(common_prefix(F.col("z"), F.col("qz"), total_bits)).alias("prefix_len"))


def recall(found: DataFrame, truth: DataFrame) -> DataFrame:
    """Per query, what share of the exhaustive answers the candidates hold."""
    hit = truth.join(found.select("query_id", "item_id", F.lit(1).alias("hit")), ["query_id", "item_id"], "left")
    return hit.groupBy("query_id").agg(F.count(F.lit(1)).alias("wanted"), F.count("hit").alias("found"))
