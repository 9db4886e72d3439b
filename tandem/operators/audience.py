"""Audiences, their Jaccard score in several forms, and the graph
of shared interests."""

from __future__ import annotations

from pyspark.sql import DataFrame
from pyspark.sql import Window as W
from pyspark.sql import functions as F


def audience(interactions: DataFrame, include_owner: bool = True) -> DataFrame:
    """The distinct users of every item."""
    rows = interactions.filter("item_id is not null and user is not null")
    if not include_owner:
        rows = rows.filter("kind <> 'owner'")
    return rows.select("item_id", "user").distinct()


def _sizes(items: DataFrame, name: str) -> DataFrame:
    return items.groupBy("item_id").agg(F.count(F.lit(1)).alias(name))


def jaccard(queries: DataFrame, items: DataFrame) -> DataFrame:
    """Exact score of query items against all items that share a user, by an
    equi-join on the user. queries: (query_id, item_id). Only the postings of the
    queries' users meet; sizes are joined after the count."""
    asked = queries.join(items, "item_id").select("query_id", F.col("item_id").alias("asked"), "user")
    shared = asked.join(items, "user").filter("item_id <> asked").groupBy("query_id", "asked", "item_id").agg(F.count(F.lit(1)).alias("inter"))
    sizes = _sizes(items, "size")
    both = shared.join(sizes, "item_id").join(sizes.select(F.col("item_id").alias("asked"), F.col("size").alias("asked_size")), "asked")
    union = F.col("size") + F.col("asked_size") - F.col("inter")
    return both.select("query_id", "item_id", "inter", union.alias("uni"), (F.col("inter") / union).alias("jaccard"))


def jaccard_self_join(items: DataFrame, tau_num: int, tau_den: int) -> DataFrame:
    """Pairs of items with a score of at least tau = tau_num / tau_den. Users
    are ranked rare first; two such items must share one of their first
    size - ceil(tau * size) + 1 users, and neither may be too small for the other.
    Items of equal users are one class: classes meet, and pairs of items come last."""
    order = items.groupBy("user").agg(F.count(F.lit(1)).alias("freq"))
    entry = F.array_sort(F.collect_list(F.struct("freq", "user")))
    sets = items.join(order, "user").groupBy("item_id").agg(entry.alias("e")).select("item_id", F.col("e.user").alias("users"))
    classes = sets.groupBy("users").agg(F.min("item_id").alias("cls")).withColumn("n", F.size("users").cast("long"))
    members = sets.join(classes, "users").select("item_id", "cls", "n")
    keep = (F.col("n") - F.ceil(F.col("n") * tau_num / tau_den) + 1).cast("int")
    prefix = classes.select("cls", "n", "users", F.posexplode(F.slice("users", F.lit(1), keep)).alias("p", "user"))
    side = lambda x: prefix.select("user", *[F.col(c).alias(c + x) for c in ("cls", "n", "users", "p")])
    enough = lambda inter: inter * (tau_den + tau_num) >= (F.col("na") + F.col("nb")) * tau_num
    parts = 4 * int(items.sparkSession.conf.get("spark.sql.shuffle.partitions"))  # few bytes, many pairs: a given number is not lowered
    met = side("a").repartition(parts, "user", "clsa").join(side("b"), "user").filter("clsa < clsb").filter((F.least("na", "nb") * tau_den) >= (F.greatest("na", "nb") * tau_num))
    met = met.filter(enough(F.least(F.col("na") - F.col("pa"), F.col("nb") - F.col("pb"))))  # no more can be shared from here on
    # a pair counts where it meets first; the filter is inside an array, so that the sets are met once
    shared = F.filter(F.array(F.array_intersect("usersa", "usersb")), lambda c: (c[0] == F.col("user")) & enough(F.size(c)))
    near = met.select("clsa", "clsb", "na", "nb", F.explode(shared).alias("c")).select("clsa", "clsb", F.size("c").cast("long").alias("inter"), (F.col("na") + F.col("nb") - F.size("c")).cast("long").alias("uni"))
    one, two = members.select(F.col("item_id").alias("x"), F.col("cls").alias("clsa")), members.select(F.col("item_id").alias("y"), F.col("cls").alias("clsb"))
    across = near.join(one, "clsa").join(two, "clsb").select(F.least("x", "y").alias("a"), F.greatest("x", "y").alias("b"), "inter", "uni")
    equal = members.select(F.col("item_id").alias("a"), "cls", "n").join(members.select(F.col("item_id").alias("b"), "cls"), "cls").filter("a < b")
    return across.unionByName(equal.select("a", "b", F.col("n").alias("inter"), F.col("n").alias("uni")))


def jaccard_nested(queries: DataFrame, items: DataFrame) -> DataFrame:
    """The literal comparison of every user with every user, as the cost
    that other forms are measured against; also counts those comparisons."""
    lists = items.groupBy("item_id").agg(F.array_sort(F.collect_set("user")).alias("users"))
    asked = queries.join(lists, "item_id").select("query_id", F.col("item_id").alias("asked"), F.col("users").alias("asked_users"))
    pairs = lists.crossJoin(F.broadcast(asked)).filter("item_id <> asked")  # ten queries
    inter = F.size(F.filter("users", lambda u: F.exists("asked_users", lambda v: u == v)))
    union = F.size("users") + F.size("asked_users") - inter
    compared = F.size("users").cast("long") * F.size("asked_users")
    return pairs.select("query_id", "item_id", inter.cast("long").alias("inter"), union.cast("long").alias("uni"), compared.alias("compared")).filter("inter > 0")


def interest_graph(items: DataFrame, min_weight: int = 1, max_audience: int | None = None, salts: int = 1) -> tuple[DataFrame, DataFrame]:
    """(nodes, edges) of the users' graph; an edge's weight is the number of
    items that both are interested in.

    M24b: `salts` deals the pairs of each item over that many tasks (each user goes
    to all salts on one side, to one on the other), for items with huge audiences;
    `max_audience` leaves such items out and `min_weight` light edges, both off by
    default since they change the graph."""
    nodes = items.select("user").distinct()
    used = items
    if max_audience is not None:
        used = items.join(_sizes(items, "size").filter(F.col("size") <= max_audience).select("item_id"), "item_id", "left_semi")
    left, right = used.select("item_id", F.col("user").alias("lo")), used.select("item_id", F.col("user").alias("hi"))
    key = ["item_id"]
    if salts > 1:
        left = left.withColumn("salt", F.pmod(F.xxhash64("lo"), F.lit(salts)))
        right = right.withColumn("salt", F.explode(F.sequence(F.lit(0).cast("long"), F.lit(salts - 1).cast("long"))))
        key = ["item_id", "salt"]
    edges = left.join(right, key).filter("lo < hi").groupBy("lo", "hi").agg(F.count(F.lit(1)).alias("weight"))
    return nodes, edges.filter(F.col("weight") >= min_weight) if min_weight > 1 else edges


def left_out(items: DataFrame, max_audience: int) -> DataFrame:
    """What max_audience costs: items left out and pairs not counted."""
    n = F.col("size")
    return _sizes(items, "size").filter(n > max_audience).agg(F.count(F.lit(1)).alias("items"), F.coalesce(F.sum(n * (n - 1) / 2).cast("long"), F.lit(0)).alias("pairs"))


def top(scores: DataFrame, score: str, k: int) -> DataFrame:
    """Ranks of the k best items of each query; ties to the smaller item."""
    rank = F.row_number().over(W.partitionBy("query_id").orderBy(F.desc(score), "item_id"))
    return scores.withColumn("rank", rank).filter(F.col("rank") <= k)


def audience_topk(queries: DataFrame, items: DataFrame, bounds: DataFrame, k: int) -> DataFrame:
    """Exact top k, refined from the histogram score, which is never below
    the exact one. The k best bounds are scored first; only items whose bound
    reaches the k-th of these scores are scored after them.
    bounds: (query_id, item_id, approx)."""
    first = top(bounds, "approx", k).select("query_id", "item_id")
    asked = queries.select("query_id", F.col("item_id").alias("asked"))
    exact_first = _pair_scores(first.join(asked, "query_id"), items)
    floor = exact_first.groupBy("query_id").agg(F.min("jaccard").alias("floor"), F.count(F.lit(1)).alias("n"))
    floor = floor.withColumn("floor", F.when(F.col("n") >= k, F.col("floor")).otherwise(0.0))
    rest = bounds.join(floor, "query_id").filter(F.col("approx") >= F.col("floor")).select("query_id", "item_id")
    scored = _pair_scores(rest.join(asked, "query_id"), items)
    return top(scored, "jaccard", k).select("query_id", "rank", "item_id", "jaccard")


def _pair_scores(pairs: DataFrame, items: DataFrame) -> DataFrame:
    """Exact scores of given (query_id, item_id, asked) pairs; 0 if disjoint."""
    mine = pairs.join(items, "item_id")
    theirs = items.select(F.col("item_id").alias("asked"), "user")
    inter = mine.join(theirs, ["asked", "user"]).groupBy("query_id", "item_id").agg(F.count(F.lit(1)).alias("inter"))
    sizes = _sizes(items, "size")
    rows = pairs.join(inter, ["query_id", "item_id"], "left").join(sizes, "item_id").join(sizes.select(F.col("item_id").alias("asked"), F.col("size").alias("asked_size")), "asked")
    i = F.coalesce("inter", F.lit(0))
    return rows.select("query_id", "item_id", (i / (F.col("size") + F.col("asked_size") - i)).alias("jaccard"))
