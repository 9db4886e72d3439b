"""Fused scores, top-K search and the recommenders compared."""

from __future__ import annotations

from pyspark.sql import DataFrame
from pyspark.sql import Window as W
from pyspark.sql import functions as F

from tandem.operators.audience import jaccard, top
from tandem.operators.histogram import similarity
from tandem.sources.scratch import Scratch

OMEGA = 0.7


def fuse(content: DataFrame, audience: DataFrame, omega: float = OMEGA, rule: str = "weighted") -> DataFrame:
    """(query_id, item_id, content, audience, fused); a side that is absent
    counts 0. Rules: weighted sum, plain average, or the larger."""
    both = content.select("query_id", "item_id", "content").join(audience.select("query_id", "item_id", "audience"), ["query_id", "item_id"], "full")
    c, a = F.coalesce("content", F.lit(0.0)), F.coalesce("audience", F.lit(0.0))
    fused = {"weighted": (1 - omega) * c + omega * a, "average": (c + a) / 2, "max": F.greatest(c, a)}[rule]
    return both.select("query_id", "item_id", c.alias("content"), a.alias("audience"), fused.alias("fused"))


def as_run(scores: DataFrame, score: str, scheme: str, k: int) -> DataFrame:
    """(scheme, query_id, rank, item_id, score): ties to the smaller item, fewer
    than k rows if there are fewer items (M54). Ranks compare scores as rounded."""
    rows = top(scores.withColumn("score", F.round(score, 9)), "score", k)
    return rows.select(F.lit(scheme).alias("scheme"), "query_id", "rank", "item_id", "score")


def filled(run: DataFrame, universe: DataFrame, queries: DataFrame, k: int) -> DataFrame:
    """A run brought to k items a scheme and query by items that it gives no score,
    in order of their id, so that runs of all schemes are judged at the same length."""
    first = universe.select("item_id").distinct().orderBy("item_id").limit(2 * k + 1)  # at most k of them are in the run already
    asked = queries.select("query_id", F.col("item_id").alias("asked"))
    spare = run.select("scheme").distinct().crossJoin(F.broadcast(asked)).crossJoin(F.broadcast(first)).filter("item_id <> asked")  # schemes by queries by 2 k + 1
    spare = spare.join(run, ["scheme", "query_id", "item_id"], "left_anti")
    have = run.groupBy("scheme", "query_id").agg(F.count(F.lit(1)).alias("have"))
    place = F.row_number().over(W.partitionBy("scheme", "query_id").orderBy("item_id"))
    more = spare.withColumn("place", place).join(have, ["scheme", "query_id"], "left").withColumn("rank", (F.col("place") + F.coalesce("have", F.lit(0))).cast("int")).filter(F.col("rank") <= k)
    return run.unionByName(more.select("scheme", "query_id", "rank", "item_id", F.lit(0.0).alias("score")))


def exhaustive(queries: DataFrame, content: DataFrame, items: DataFrame, k: int, omega: float = OMEGA, rule: str = "weighted", scheme: str = "fused") -> DataFrame:
    """Top k of all items by the fused score, in one plan."""
    audience = jaccard(queries, items).withColumnRenamed("jaccard", "audience")
    return as_run(fuse(content, audience, omega, rule), "fused", scheme, k)


def audience_candidates(queries: DataFrame, postings: DataFrame, limit: int | None = None) -> DataFrame:
    """Items of the query's communities by the histogram score."""
    scored = similarity(queries, postings)
    rank = F.row_number().over(W.partitionBy("query_id").orderBy(F.desc("approx"), "item_id"))
    rows = scored.withColumn("rank", rank)
    return rows if limit is None else rows.filter(F.col("rank") <= limit)


def search(queries: DataFrame, content_scores, content_candidates: DataFrame, items: DataFrame, postings: DataFrame, k: int, omega: float = OMEGA, stop: str = "bound", first: int = 64, max_rounds: int = 30, content_bound: DataFrame | None = None) -> tuple[DataFrame, dict]:
    """Candidates of both kinds in rounds of doubling size, all queries at once.

    content_scores(pairs) gives (query_id, item_id, content) of given pairs;
    content_candidates: (query_id, item_id, rank), by the index; content_bound:
    (query_id, item_id, upper), by default 1 for every item.

    stop: `bound` ends a query when its k-th score is not below what any item not
    yet seen can reach, (1 - omega) * content bound + omega * histogram bound,
    which makes the answer exact; `rounds` when a round adds nothing to the top k;
    `exhaust` when there are no candidates left. Returns the run and counts of
    rounds and scored pairs."""
    spark = queries.sparkSession
    scratch = Scratch(spark, "search")
    bounds = scratch.keep(audience_candidates(queries, postings).select("query_id", "item_id", "approx", F.col("rank").alias("arank")))
    found = scratch.keep(content_candidates.select("query_id", "item_id", F.col("rank").alias("crank")))
    every = bounds.select("query_id", "item_id").unionByName(found.select("query_id", "item_id"))
    if content_bound is not None:  # items that neither generator has met can still have a content score
        every = every.unionByName(content_bound.select("query_id", "item_id"))
    every = every.distinct()
    upper = F.lit(1.0) if content_bound is None else F.coalesce("upper", F.lit(0.0))
    plan = every.join(bounds, ["query_id", "item_id"], "left").join(found, ["query_id", "item_id"], "left")
    if content_bound is not None:
        plan = plan.join(content_bound, ["query_id", "item_id"], "left")
    reach = (1 - omega) * upper + omega * F.coalesce("approx", F.lit(0.0))
    early = F.least(F.coalesce("arank", F.lit(1 << 40)), F.coalesce("crank", F.lit(1 << 40)))
    # the safe rule may take candidates by their bound, which interleaves both kinds best
    order = [F.desc("reach")] if stop == "bound" and content_bound is not None else []
    plan = plan.select("query_id", "item_id", reach.alias("reach"), early.alias("early"))
    turn = F.row_number().over(W.partitionBy("query_id").orderBy(*order, "early", "item_id"))
    plan = scratch.keep(plan.select("query_id", "item_id", "reach", turn.alias("turn")))
    open_queries = scratch.keep(queries.select("query_id", "item_id"))
    best, scored, low, size, rounds = None, 0, 0, first, 0
    while rounds < max_rounds:
        rounds += 1
        part = plan.filter((F.col("turn") > low) & (F.col("turn") <= low + size)).join(F.broadcast(open_queries.select("query_id")), "query_id")
        pairs = scratch.keep(part.select("query_id", "item_id"))
        n = pairs.count()
        scored += n
        before = best
        if n:
            content = content_scores(pairs)
            asked = queries.select("query_id", F.col("item_id").alias("asked"))
            exact = jaccard_of(pairs.join(asked, "query_id"), items)
            fused = pairs.join(fuse(content, exact, omega).select("query_id", "item_id", "fused"), ["query_id", "item_id"], "left").select("query_id", "item_id", F.coalesce("fused", F.lit(0.0)).alias("fused"))
            merged = fused if best is None else fused.unionByName(best.select("query_id", "item_id", "fused"))
            best = scratch.keep(top(merged, "fused", k).select("query_id", "item_id", "fused"))
        low, size = low + size, size * 2
        rest = plan.filter(F.col("turn") > low)
        if best is None:
            if rest.isEmpty():
                break
            continue
        kth = best.groupBy("query_id").agg(F.count(F.lit(1)).alias("n"), F.min("fused").alias("kth"))
        if stop == "bound":
            left = rest.groupBy("query_id").agg(F.max("reach").alias("reach"))
            still = left.join(kth, "query_id", "left").filter(F.coalesce(F.col("n") < k, F.lit(True)) | (F.col("reach") >= F.col("kth"))).select("query_id")
        elif stop == "rounds":
            old = best.limit(0) if before is None else before
            still = rest.select("query_id").distinct() if before is None else best.join(old.select("query_id", "item_id"), ["query_id", "item_id"], "left_anti").select("query_id").distinct().join(rest.select("query_id").distinct(), "query_id")
        else:
            still = rest.select("query_id").distinct()
        open_queries = scratch.keep(queries.join(still, "query_id", "left_semi").select("query_id", "item_id"))
        if open_queries.isEmpty():
            break
    run = as_run(best, "fused", "search", k) if best is not None else spark.createDataFrame([], "scheme string, query_id int, rank int, item_id long, score double")
    return run, {"rounds": rounds, "scored": scored}


def jaccard_of(pairs: DataFrame, items: DataFrame) -> DataFrame:
    """Exact audience score of given (query_id, item_id, asked) pairs."""
    from tandem.operators.audience import _pair_scores

    return _pair_scores(pairs, items).withColumnRenamed("jaccard", "audience")


# Text, visual and rhythm, with feedback --------------------------------------


def text_scores(queries: DataFrame, docs: DataFrame, features: int = 1 << 14) -> DataFrame:
    """Cosine of TF-IDF vectors, by a join on the term: (query_id, item_id, s)."""
    from pyspark.ml.feature import IDF, HashingTF, RegexTokenizer
    from pyspark.ml.functions import vector_to_array

    words = RegexTokenizer(inputCol="text", outputCol="words", pattern=r"\s+").transform(docs.filter("text is not null"))
    tf = HashingTF(inputCol="words", outputCol="tf", numFeatures=features).transform(words)
    vectors = IDF(inputCol="tf", outputCol="v").fit(tf).transform(tf)
    entries = vectors.select(F.col("doc_id").alias("item_id"), F.posexplode(vector_to_array("v")).alias("term", "x")).filter("x > 0")
    norm = entries.groupBy("item_id").agg(F.sqrt(F.sum(F.col("x") * F.col("x"))).alias("norm"))
    unit = entries.join(norm, "item_id").select("item_id", "term", (F.col("x") / F.col("norm")).alias("x"))
    asked = queries.join(unit, "item_id").select("query_id", F.col("item_id").alias("asked"), "term", F.col("x").alias("y"))
    return unit.join(F.broadcast(asked), "term").filter("item_id <> asked").groupBy("query_id", "item_id").agg(F.sum(F.col("x") * F.col("y")).alias("s"))


def overlap_scores(queries: DataFrame, bins: DataFrame) -> DataFrame:
    """Histogram intersection of normalised (item_id, bin, share)."""
    asked = queries.join(bins, "item_id").select("query_id", F.col("item_id").alias("asked"), "bin", F.col("share").alias("y"))
    return bins.join(F.broadcast(asked), "bin").filter("item_id <> asked").groupBy("query_id", "item_id").agg(F.sum(F.least("share", "y")).alias("s"))


def shares(values: DataFrame) -> DataFrame:
    """(item_id, bin, share) of (item_id, bin) rows."""
    n = values.groupBy("item_id", "bin").agg(F.count(F.lit(1)).alias("n"))
    return n.select("item_id", "bin", (F.col("n") / F.sum("n").over(W.partitionBy("item_id"))).alias("share"))


def multimodal(modalities: list[DataFrame], clicks: DataFrame, k: int, rounds: int = 1, rate: float = 0.5) -> DataFrame:
    """Linear fusion of modalities, whose weights move towards those that rank
    the clicked items well. clicks: (query_id, item_id). Nothing but three weights
    and one mean a modality come to the driver."""
    scratch = Scratch(modalities[0].sparkSession, "multimodal")
    parts = [scratch.keep(m.select("query_id", "item_id", F.col("s").alias(f"s{i}"))) for i, m in enumerate(modalities)]
    joined = parts[0]
    for p in parts[1:]:
        joined = joined.join(p, ["query_id", "item_id"], "full")
    joined = scratch.keep(joined.select("query_id", "item_id", *[F.coalesce(f"s{i}", F.lit(0.0)).alias(f"s{i}") for i in range(len(parts))]))
    weights = [1 / len(parts)] * len(parts)
    for _ in range(rounds):
        means = joined.join(clicks, ["query_id", "item_id"], "left_semi").agg(*[F.avg(f"s{i}").alias(f"m{i}") for i in range(len(parts))]).first()
        everywhere = joined.agg(*[F.avg(f"s{i}").alias(f"m{i}") for i in range(len(parts))]).first()
        gain = [(means[i] or 0.0) / ((everywhere[i] or 0.0) + 1e-9) for i in range(len(parts))]
        total = sum(gain) or 1.0
        weights = [(1 - rate) * w + rate * g / total for w, g in zip(weights, gain, strict=True)]
    score = sum((F.col(f"s{i}") * w for i, w in enumerate(weights)), F.lit(0.0))
    return as_run(joined.select("query_id", "item_id", score.alias("s")), "s", "multimodal_feedback", k)
