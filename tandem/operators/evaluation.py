"""Accuracy of runs against ratings, and of clusters."""

from __future__ import annotations

from pyspark.sql import Column, DataFrame
from pyspark.sql import Window as W
from pyspark.sql import functions as F

EVALUATORS = 10
CUTOFF = 4


def jitter(query: Column, item: Column, evaluator: Column) -> Column:
    """-1, 0 or 1 from plain arithmetic, so that any engine draws the same."""
    return ((query * 7919 + item * 104729 + evaluator * 1299709) % 1009 % 3 - 1).cast("int")


def simulate_ratings(truth: DataFrame, evaluators: int = EVALUATORS) -> DataFrame:
    """(query_id, item_id, evaluator, rating 1..5) around a base rating."""
    rows = truth.withColumn("evaluator", F.explode(F.sequence(F.lit(1), F.lit(evaluators))))
    rating = F.least(F.lit(5), F.greatest(F.lit(1), F.col("base") + jitter(F.col("query_id"), F.col("item_id"), F.col("evaluator"))))
    return rows.select("query_id", "item_id", "evaluator", rating.cast("int").alias("rating"))


def rated(run: DataFrame, ratings: DataFrame, n: int) -> DataFrame:
    """The top n of a run with r, the mean rating (1 where nobody rated)."""
    mean = ratings.groupBy("query_id", "item_id").agg(F.avg("rating").alias("r"))
    return run.filter(F.col("rank") <= n).join(mean, ["query_id", "item_id"], "left").withColumn("r", F.coalesce("r", F.lit(1.0)))


def relevant(cutoff: float, strict: bool) -> Column:
    """Whether r is above the cutoff, or not below it."""
    return F.col("r") > cutoff if strict else F.col("r") >= cutoff


def average_rating(run: DataFrame, ratings: DataFrame, n: int) -> DataFrame:
    """Per scheme, the mean over queries of the ratings of the top n, over n: a
    rank that has no item adds nothing."""
    each = rated(run, ratings, n).groupBy("scheme", "query_id").agg((F.sum("r") / n).alias("x"))
    return each.groupBy("scheme").agg(F.avg("x").alias("value"))


def accuracy(run: DataFrame, ratings: DataFrame, n: int, cutoff: float = CUTOFF, strict: bool = True) -> DataFrame:
    """The share of the top n that is rated above the cutoff."""
    each = rated(run, ratings, n).groupBy("scheme", "query_id").agg((F.sum(relevant(cutoff, strict).cast("double")) / n).alias("x"))
    return each.groupBy("scheme").agg(F.avg("x").alias("value"))


def average_precision(run: DataFrame, ratings: DataFrame, n: int, cutoff: float = CUTOFF, strict: bool = True, normalize: str | None = None) -> DataFrame:
    """(scheme, query_id, ap). Precision at every relevant rank, added up; or
    divided by the relevant items retrieved, or by all there are."""
    rows = rated(run, ratings, n).withColumn("rel", relevant(cutoff, strict).cast("int"))
    seen = F.sum("rel").over(W.partitionBy("scheme", "query_id").orderBy("rank").rowsBetween(W.unboundedPreceding, 0))
    sums = rows.withColumn("p", F.col("rel") * seen / F.col("rank")).groupBy("scheme", "query_id").agg(F.sum("p").alias("s"), F.sum("rel").alias("hits"))
    if normalize is None:
        return sums.select("scheme", "query_id", F.col("s").alias("ap"))
    if normalize == "retrieved":
        return sums.select("scheme", "query_id", F.when(F.col("hits") > 0, F.col("s") / F.col("hits")).otherwise(0.0).alias("ap"))
    mean = ratings.groupBy("query_id", "item_id").agg(F.avg("rating").alias("r")).filter(relevant(cutoff, strict)).groupBy("query_id").agg(F.count(F.lit(1)).alias("all"))
    joined = sums.join(mean, "query_id", "left")
    return joined.select("scheme", "query_id", F.when(F.col("all") > 0, F.col("s") / F.col("all")).otherwise(0.0).alias("ap"))


def mean_average_precision(run: DataFrame, ratings: DataFrame, n: int, queries: DataFrame, **options) -> DataFrame:
    """Mean over all queries; one without any answer counts 0."""
    ap = average_precision(run, ratings, n, **options)
    every = run.select("scheme").distinct().crossJoin(F.broadcast(queries.select("query_id")))  # schemes by ten queries
    return every.join(ap, ["scheme", "query_id"], "left").groupBy("scheme").agg(F.avg(F.coalesce("ap", F.lit(0.0))).alias("value"))


def report(run: DataFrame, ratings: DataFrame, queries: DataFrame, cutoffs=(5, 10, 20), digits: int = 6) -> DataFrame:
    """(scheme, n, measure, value) of all three measures at every cut-off, in one
    pass, over n and over all queries: a rank or query without an answer adds
    nothing."""
    top = rated(run, ratings, max(cutoffs)).withColumn("rel", relevant(CUTOFF, True).cast("int"))
    seen = F.sum("rel").over(W.partitionBy("scheme", "query_id").orderBy("rank").rowsBetween(W.unboundedPreceding, 0))
    rows = top.withColumn("p", F.col("rel") * seen / F.col("rank")).withColumn("n", F.explode(F.array(*[F.lit(c) for c in cutoffs]))).filter("rank <= n")
    each = rows.groupBy("scheme", "n", "query_id").agg((F.sum("r") / F.col("n")).alias("ar"), (F.sum("rel") / F.col("n")).alias("ac"), F.sum("p").alias("ap"))
    total = queries.select("query_id").distinct().agg(F.count(F.lit(1)).alias("queries"))
    sums = each.groupBy("scheme", "n").agg(*[F.sum(m).alias(m) for m in ("ar", "ac", "ap")]).crossJoin(F.broadcast(total))  # one row
    wide = sums.select("scheme", "n", *[(F.col(m) / F.col("queries")).alias(name) for m, name in (("ar", "ar"), ("ac", "ac"), ("ap", "map"))])
    return wide.unpivot(["scheme", "n"], ["ar", "ac", "map"], "measure", "value").withColumn("value", F.round("value", digits))


def rating_spread(ratings: DataFrame) -> DataFrame:
    """Agreement of the evaluators on every item."""
    return ratings.groupBy("query_id", "item_id").agg(F.round(F.avg("rating"), 6).alias("mean"), F.round(F.stddev_pop("rating"), 6).alias("spread"))


def approximation_error(exact: DataFrame, approx: DataFrame) -> DataFrame:
    """How far the histogram score lies above the exact one."""
    rows = approx.join(exact.select("query_id", "item_id", "jaccard"), ["query_id", "item_id"], "left")
    gap = F.col("approx") - F.coalesce("jaccard", F.lit(0.0))
    return rows.select(gap.alias("gap")).agg(F.count(F.lit(1)).alias("pairs"), F.round(F.avg("gap"), 6).alias("mean"), F.round(F.max("gap"), 6).alias("largest"), F.round(F.min("gap"), 6).alias("least"), F.round(F.percentile("gap", F.lit(0.5)), 6).alias("median"))


def sampled_items(items: DataFrame, n: int = 2000) -> DataFrame:
    """The rows of n items, chosen by the hash of their id; all, if there are no more."""
    chosen = items.select("item_id").distinct().orderBy(F.xxhash64("item_id"), "item_id").limit(n)
    return items.join(F.broadcast(chosen), "item_id", "left_semi")  # n rows


def user_distances(items: DataFrame) -> DataFrame:
    """(a, b, d) of all ordered pairs of users, 1 - Jaccard of their item sets. It is
    quadratic in the users: give it those of sampled items."""
    sizes = items.groupBy("user").agg(F.count(F.lit(1)).alias("n"))
    both = items.select("item_id", F.col("user").alias("a")).join(items.select("item_id", F.col("user").alias("b")), "item_id").filter("a <> b").groupBy("a", "b").agg(F.count(F.lit(1)).alias("inter"))
    pairs = sizes.select(F.col("user").alias("a"), F.col("n").alias("na")).join(sizes.select(F.col("user").alias("b"), F.col("n").alias("nb")), F.col("a") != F.col("b"))
    rows = pairs.join(both, ["a", "b"], "left")
    i = F.coalesce("inter", F.lit(0))
    return rows.select("a", "b", (1 - i / (F.col("na") + F.col("nb") - i)).alias("d"))


def silhouette(membership: DataFrame, distances: DataFrame) -> DataFrame:
    """E5: mean silhouette; a cluster of one user scores 0."""
    c = membership.select(F.col("user").alias("a"), F.col("community").alias("ca"))
    o = membership.select(F.col("user").alias("b"), F.col("community").alias("cb"))
    mean = distances.join(c, "a").join(o, "b").groupBy("a", "ca", "cb").agg(F.avg("d").alias("m"))
    own = F.max(F.when(F.col("ca") == F.col("cb"), F.col("m")))
    other = F.min(F.when(F.col("ca") != F.col("cb"), F.col("m")))
    each = mean.groupBy("a").agg(own.alias("x"), other.alias("y"))
    s = F.when(F.col("x").isNull() | F.col("y").isNull(), 0.0).otherwise((F.col("y") - F.col("x")) / F.greatest("x", "y"))
    return c.join(each, "a", "left").agg(F.count(F.lit(1)).alias("users"), F.round(F.avg(F.coalesce(s, F.lit(0.0))), 6).alias("silhouette"))
