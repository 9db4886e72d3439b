"""Audiences as counts per community, and their score."""

from __future__ import annotations

from pyspark.sql import DataFrame
from pyspark.sql import functions as F


def histograms(audience: DataFrame, membership: DataFrame) -> DataFrame:
    """M29, sparse: (item_id, community, cnt). Users without a community count in 0."""
    known = audience.join(membership, "user", "left")
    return known.groupBy("item_id", F.coalesce("community", F.lit(0)).alias("community")).agg(F.count(F.lit(1)).alias("cnt"))


def as_array(sparse: DataFrame, k: int) -> DataFrame:
    """M29, array: (item_id, hist) with k + 1 counts, bucket 0 first."""
    entries = sparse.groupBy("item_id").agg(F.map_from_entries(F.collect_list(F.struct("community", "cnt"))).alias("m"))  # k + 1 entries at most
    return entries.select("item_id", F.transform(F.sequence(F.lit(0), F.lit(k)), lambda c: F.coalesce(F.element_at("m", c), F.lit(0)).cast("long")).alias("hist"))


def as_columns(sparse: DataFrame, k: int) -> DataFrame:
    """M29, wide: one column of counts per community, d0 .. dk."""
    wide = sparse.groupBy("item_id").pivot("community", list(range(k + 1))).agg(F.first("cnt"))
    return wide.select("item_id", *[F.coalesce(F.col(f"`{c}`"), F.lit(0)).cast("long").alias(f"d{c}") for c in range(k + 1)])


def similarity(queries: DataFrame, sparse: DataFrame) -> DataFrame:
    """M30 on the sparse layout: (query_id, item_id, approx) of items that share a
    community with the query. The sum of maxima is both sizes less the sum of minima."""
    sizes = sparse.groupBy("item_id").agg(F.sum("cnt").alias("size"))
    asked = queries.join(sparse, "item_id").select("query_id", F.col("item_id").alias("asked"), "community", F.col("cnt").alias("asked_cnt"))
    common = asked.join(sparse, "community").filter("item_id <> asked").groupBy("query_id", "asked", "item_id").agg(F.sum(F.least("cnt", "asked_cnt")).alias("low"))
    rows = common.join(sizes, "item_id").join(sizes.select(F.col("item_id").alias("asked"), F.col("size").alias("asked_size")), "asked")
    return rows.select("query_id", "item_id", (F.col("low") / (F.col("size") + F.col("asked_size") - F.col("low"))).alias("approx"))


def similarity_wide(queries: DataFrame, wide: DataFrame, k: int) -> DataFrame:
    """M30 on the wide layout: one generated expression per pair, items scanned
    once for a whole block of queries (broadcast: ten rows of k + 2 numbers)."""
    asked = queries.join(wide, "item_id").select("query_id", F.col("item_id").alias("asked"), *[F.col(f"d{c}").alias(f"q{c}") for c in range(k + 1)])
    low = sum((F.least(f"d{c}", f"q{c}") for c in range(1, k + 1)), F.least("d0", "q0"))
    high = sum((F.greatest(f"d{c}", f"q{c}") for c in range(1, k + 1)), F.greatest("d0", "q0"))
    pairs = wide.crossJoin(F.broadcast(asked)).filter("item_id <> asked")
    return pairs.select("query_id", "item_id", (low / high).alias("approx"), low.alias("low")).filter("low > 0").drop("low")


def similarity_array(queries: DataFrame, arrays: DataFrame) -> DataFrame:
    """M30 on the array layout."""
    asked = queries.join(arrays, "item_id").select("query_id", F.col("item_id").alias("asked"), F.col("hist").alias("q"))
    total = lambda f: F.aggregate(F.zip_with("hist", "q", f), F.lit(0).cast("long"), lambda s, x: s + x)
    pairs = arrays.crossJoin(F.broadcast(asked)).filter("item_id <> asked")
    low = total(lambda a, b: F.least(a, b))
    return pairs.select("query_id", "item_id", (low / total(lambda a, b: F.greatest(a, b))).alias("approx"), low.alias("low")).filter("low > 0").drop("low")


def postings(sparse: DataFrame) -> DataFrame:
    """The histogram as one inverted list for each community, clustered so
    that a reader of a few communities reads few files."""
    return sparse.select("community", "item_id", "cnt").repartitionByRange("community", "item_id").sortWithinPartitions("community", "item_id")
