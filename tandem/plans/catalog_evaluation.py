"""Queries of M37-M47, B7, B8, E1-E12, W0-W14 and their SQL where there is one."""

from __future__ import annotations

import time

from pyspark.sql import functions as F

from tandem.functions.python import average_precision_udaf
from tandem.operators import alignment as L
from tandem.operators import audience as A
from tandem.operators import communities as C
from tandem.operators import emd as E
from tandem.operators import evaluation as V
from tandem.operators import histogram as H
from tandem.operators import maintenance as M
from tandem.operators import namehash
from tandem.plans import catalog_content as X
from tandem.plans import community_sql as Q
from tandem.plans import fusion as P
from tandem.plans.catalog_audience import APPROX, BASE, COHORT, JACCARD, MEMBERS_SQL, PLANTED, PURCHASE, cohort_graph, cohort_members, items_of
from tandem.registry import register
from tandem.sources import carriers as S
from tandem.sources.scratch import Scratch

MONTHS = S.TEST_MONTHS


def _rows(spark, rows, schema):
    return spark.createDataFrame(rows, schema)


# M37-M47 -----------------------------------------------------------------------

_NEW = f"WITH {S.sql_dated('none', S.SOURCE_END, MONTHS[0])}, {S.SQL_EDGES}"


@register("m37", f"{_NEW} SELECT lo, hi, weight FROM edges")
def m37(spark, d):
    return M.new_connections(S.dated(spark, d), S.SOURCE_END, MONTHS[0])


_OLD = S.sql_dated("none", S.SOURCE_START, S.SOURCE_END).split("audience AS", 1)[1]


@register(
    "m37_cumulative",
    f"{_NEW}, old_audience AS {_OLD}, old_edges AS (SELECT a.usr AS lo, b.usr AS hi, count(*) AS weight FROM old_audience a JOIN old_audience b ON a.item_id = b.item_id AND a.usr < b.usr GROUP BY 1, 2) SELECT e.lo, e.hi, e.weight + coalesce(o.weight, 0) AS weight FROM edges e LEFT JOIN old_edges o ON e.lo = o.lo AND e.hi = o.hi",
)
def m37_cumulative(spark, d):
    rows = S.dated(spark, d)
    old = M.new_connections(rows, S.SOURCE_START, S.SOURCE_END)
    return M.new_connections(rows, S.SOURCE_END, MONTHS[0], old, "cumulative")


@register(
    "m38",
    f"""WITH {S.sql_dated('none', S.SOURCE_END, MONTHS[0])}, {S.SQL_EDGES}, everyone AS (SELECT DISTINCT {S._COHORT_USER} AS usr FROM rows_ WHERE {S._PLANTED}),
{PLANTED.replace('SELECT DISTINCT usr FROM audience', 'SELECT usr FROM everyone')}
SELECT least(a.community, b.community) AS id_lo, greatest(a.community, b.community) AS id_hi, max(weight) AS max_weight, a.community = b.community AS same
FROM edges JOIN members a ON lo = a.usr JOIN members b ON hi = b.usr GROUP BY 1, 2, 4""",
)
def m38(spark, d):
    return M.strongest_links(m37(spark, d), cohort_members(spark, d)[1])


def maintained(spark, d, k, months, test_filter, rule="flagged"):
    rows = Scratch(spark, "dated").keep(S.dated(spark, d, test_filter))
    state = M.start_state(rows, S.SOURCE_START, S.SOURCE_END, k)
    out = []
    for m in range(months):
        start = S.SOURCE_END if m == 0 else MONTHS[m - 1]
        began = time.time()
        state, stats = M.maintain(state, M.new_connections(rows, start, MONTHS[m]), rule)
        out.append({"month": m + 1, **stats, "w": state.w, "seconds": time.time() - began})
    return rows, state, out


_STATS = ["edges", "w", "after_merge", "unions", "candidates", "cuts", "communities", "union_users", "split_users", "touched_users", "touched_items"]


def _stats(spark, out):
    return _rows(spark, [(o["month"], *[int(o[c]) for c in _STATS]) for o in out], "month int, " + ", ".join(f"{c} long" for c in _STATS))


@register("m39", f"{Q.MONTH} SELECT old_id, new_id FROM ids")
def m39(spark, d):
    """Old and new id of every community after the first month's merge."""
    rows = S.dated(spark, d)
    state = M.start_state(rows, S.SOURCE_START, S.SOURCE_END, 20)
    links = M.strongest_links(M.new_connections(rows, S.SOURCE_END, MONTHS[0]), state.membership)
    return _rows(spark, sorted(M.merge(links, state.membership, state.w).items()), "old_id int, new_id int")


@register("m40", f"{Q.MONTH} SELECT community, reason, 'flagged' AS rule FROM flagged UNION ALL SELECT c, 'faded', 'faded' FROM inside, limit_ WHERE m < w")
def m40(spark, d):
    rows = S.dated(spark, d)
    state = M.start_state(rows, S.SOURCE_START, S.SOURCE_END, 20)
    links = M.strongest_links(M.new_connections(rows, S.SOURCE_END, MONTHS[0]), state.membership)
    ids = M.merge(links, state.membership, state.w)
    found = [(c, why, rule) for rule in ("flagged", "faded") for c, why in M.split_candidates(links, ids, state.w, rule).items()]
    return _rows(spark, found, "community int, reason string, rule string")


@register("m41", f"{Q.SPLIT} SELECT usr AS \"user\", community FROM members")
def m41(spark, d):
    """Membership after one month: merged, then split until 20 are left."""
    return maintained(spark, d, 20, 1, "none")[1].membership


@register("m42", f"{Q.SPLIT} SELECT item_id, coalesce(community, 0) AS community, count(*) AS cnt FROM audience LEFT JOIN members USING (usr) GROUP BY 1, 2")
def m42(spark, d):
    return maintained(spark, d, 20, 1, "none")[1].histogram


@register("m42_postings", f"{Q.SPLIT} SELECT coalesce(community, 0) AS community, item_id, count(*) AS cnt FROM audience LEFT JOIN members USING (usr) GROUP BY 1, 2")
def m42_postings(spark, d):
    """The inverted lists after one month, touched items anew and others kept."""
    return maintained(spark, d, 20, 1, "none")[1].postings


@register("m42_chains", f"{Q.SPLIT} SELECT usr AS \"user\", community FROM members")
def m42_chains(spark, d):
    """What the look-up table says of every user after one month."""
    state = maintained(spark, d, 20, 1, "none")[1]
    return namehash.lookup(state.membership.select("user"), state.chains, state.size).select("user", "community")


register("m43")(lambda spark, d: _stats(spark, maintained(spark, d, 20, 4, "none")[2]))
register("m43_faded")(lambda spark, d: _stats(spark, maintained(spark, d, 20, 2, "none", "faded")[2]))
register("m44", f"{Q.REBUILT} SELECT usr AS \"user\", community FROM members")(lambda spark, d: M.rebuild(S.dated(spark, d), MONTHS[0], 20))


@register("m45")
def m45(spark, d):
    """Cost of the update by its formula, for unit costs of 1."""
    out = maintained(spark, d, 20, 2, "none")[2]
    return _rows(spark, [(o["month"], float(M.update_cost(o))) for o in out], "month int, cost double")


@register(
    "m47",
    f"""{Q.cohort_members(20)}, both_ AS (SELECT community AS x, CAST(split_part(usr, '-', 1) AS INT) % 5 AS y, count(*) AS n FROM members GROUP BY 1, 2),
sums AS (SELECT sum(n * (n - 1) / 2.0::DOUBLE) AS s, sum(n)::DOUBLE * (sum(n)::DOUBLE - 1) / 2 AS pairs,
  (SELECT sum(c * (c - 1) / 2.0::DOUBLE) FROM (SELECT sum(n) AS c FROM both_ GROUP BY x)) AS a, (SELECT sum(c * (c - 1) / 2.0::DOUBLE) FROM (SELECT sum(n) AS c FROM both_ GROUP BY y)) AS b FROM both_)
SELECT round((pairs + 2 * s - a - b) / pairs, 6) AS rand, round((s - a * b / pairs) / ((a + b) / 2 - a * b / pairs), 6) AS adjusted_rand FROM sums""",
)
def m47(spark, d):
    """Extraction at k = 20 against the five planted groups of the cohort carrier."""
    members = cohort_members(spark, d, 20)[1]
    planted = members.select("user", (F.split("user", "-")[0].cast("int") % 5).alias("community"))
    return M.agreement(members, planted)


register("b7")(lambda spark, d: C.spectral(*cohort_graph(spark, d)[1:], 5))
register("b7_power")(lambda spark, d: C.power_iteration(*cohort_graph(spark, d)[1:], 5))
register("b8")(lambda spark, d: C.balanced_cut(*cohort_graph(spark, d)[1:], 5))

# E1-E12 ------------------------------------------------------------------------


def truth(spark, d, queries=None):
    """(query_id, item_id, base): 3 within a planted group, and for near copies of
    the query's document (5-word shingles) up to three more; 1 otherwise. Only
    rows above 1 are kept; a pair without a row has 1."""
    queries = S.source_items(spark, d) if queries is None else queries
    parts = S.table(spark, d, "part").select(F.col("p_partkey").alias("item_id"), (S._brand_number() % 5).alias("g"))
    mine = queries.join(parts, "item_id").select("query_id", F.col("item_id").alias("asked"), "g")
    group = parts.join(F.broadcast(mine), "g").filter("item_id <> asked").select("query_id", "item_id", F.lit(2).alias("plus"))
    near = shingle_pairs(spark, d, queries).select("query_id", "item_id", F.when(F.col("j") >= 0.99, 3).when(F.col("j") >= 0.7, 2).when(F.col("j") >= 0.3, 1).otherwise(0).alias("plus"))
    return group.unionByName(near).groupBy("query_id", "item_id").agg(F.least(F.lit(5), 1 + F.sum("plus")).cast("int").alias("base")).filter("base > 1")


def shingle_pairs(spark, d, queries):
    """Jaccard of 5-word shingles between query documents and all others, by an
    their hashes; the query side is ten documents."""
    docs = S.table(spark, d, "documents").filter("doc_id is not null and text is not null").select(F.col("doc_id").alias("item_id"), F.lower("text").alias("text"))
    asked = Scratch(spark, "shingles").keep(docs.join(F.broadcast(queries), "item_id").select("query_id", "item_id", "text"))
    return L.shared_shingles(asked, docs).select("query_id", "item_id", (F.col("i") / (F.col("n") + F.col("m") - F.col("i"))).alias("j"))


_TRUTH = """truth AS (
  SELECT s.query_id, p.p_partkey AS item_id, 3 AS base FROM sources s JOIN part q ON q.p_partkey = s.item_id
  JOIN part p ON CAST(substr(p.p_brand, 7) AS INT) % 5 = CAST(substr(q.p_brand, 7) AS INT) % 5 AND p.p_partkey <> s.item_id),
ratings AS (SELECT query_id, item_id, e AS evaluator, least(5, greatest(1, base + CAST((query_id * 7919 + item_id * 104729 + e * 1299709) % 1009 % 3 - 1 AS INT))) AS rating FROM truth, range(1, 11) AS r(e))"""


def group_ratings(spark, d):
    """Ratings from the planted groups alone, which SQL can repeat."""
    parts = S.table(spark, d, "part").select(F.col("p_partkey").alias("item_id"), (S._brand_number() % 5).alias("g"))
    mine = S.source_items(spark, d).join(parts, "item_id").select("query_id", F.col("item_id").alias("asked"), "g")
    rows = parts.join(F.broadcast(mine), "g").filter("item_id <> asked").select("query_id", "item_id", F.lit(3).alias("base"))
    return V.simulate_ratings(rows)


@register("e6", f"WITH {S.SQL_SOURCES}, {_TRUTH} SELECT query_id, item_id, CAST(evaluator AS INT) AS evaluator, CAST(rating AS INT) AS rating FROM ratings")
def e6(spark, d):
    return group_ratings(spark, d)


@register("e12", f"WITH {S.SQL_SOURCES}, {_TRUTH} SELECT query_id, item_id, round(avg(rating), 6) AS mean, round(stddev_pop(rating), 6) AS spread FROM ratings GROUP BY 1, 2")
def e12(spark, d):
    return V.rating_spread(group_ratings(spark, d))


CUT, N = 2.9, 10
_RUN = f"""WITH {COHORT}, {S.SQL_SOURCES}, {JACCARD}, {_TRUTH}, run AS ({X.ranked_sql('jac', 'jaccard', 'audience_only')}),
means AS (SELECT query_id, item_id, avg(rating) AS r FROM ratings GROUP BY 1, 2),
rated AS (SELECT run.query_id, run.rank, coalesce(r, 1.0) AS r, CAST(coalesce(r, 1.0) > {CUT} AS INT) AS rel FROM run LEFT JOIN means USING (query_id, item_id))"""


def cohort_run(spark, d):
    scores = A.jaccard(S.source_items(spark, d), items_of(spark, d, "cohort"))
    return P.as_run(scores, "jaccard", "audience_only", X.TOP)


@register("e1", f"{_RUN} SELECT 'audience_only' AS scheme, round(avg(x), 6) AS value FROM (SELECT sum(r) / {N}::DOUBLE AS x FROM rated GROUP BY query_id)")
def e1(spark, d):
    return V.average_rating(cohort_run(spark, d), group_ratings(spark, d), N).withColumn("value", F.round("value", 6))


@register("e2", f"{_RUN} SELECT 'audience_only' AS scheme, round(avg(x), 6) AS value FROM (SELECT sum(rel) / {N}::DOUBLE AS x FROM rated GROUP BY query_id)")
def e2(spark, d):
    return V.accuracy(cohort_run(spark, d), group_ratings(spark, d), N, cutoff=CUT).withColumn("value", F.round("value", 6))


_AP = "aps AS (SELECT query_id, sum(rel * seen / rank::DOUBLE) AS ap, sum(rel) AS hits FROM (SELECT *, sum(rel) OVER (PARTITION BY query_id ORDER BY rank) AS seen FROM rated) GROUP BY 1)"


@register("e3", f"{_RUN}, {_AP} SELECT 'audience_only' AS scheme, query_id, round(ap, 6) AS ap, round(CASE WHEN hits > 0 THEN ap / hits ELSE 0 END, 6) AS ap_retrieved FROM aps")
def e3(spark, d):
    run, ratings = cohort_run(spark, d), group_ratings(spark, d)
    plain = V.average_precision(run, ratings, N, cutoff=CUT)
    share = V.average_precision(run, ratings, N, cutoff=CUT, normalize="retrieved").withColumnRenamed("ap", "ap_retrieved")
    return plain.join(share, ["scheme", "query_id"]).select("scheme", "query_id", F.round("ap", 6).alias("ap"), F.round("ap_retrieved", 6).alias("ap_retrieved"))


@register("u5", f"{_RUN}, {_AP} SELECT query_id, round(ap, 6) AS ap FROM aps")
def u5(spark, d):
    """The literal precision of E3 as a grouped aggregate in Python."""
    rows = V.rated(cohort_run(spark, d), group_ratings(spark, d), N).withColumn("rel", V.relevant(CUT, True).cast("int"))
    return rows.groupBy("query_id").agg(F.round(average_precision_udaf()("rank", "rel"), 6).alias("ap"))


@register("e4", f"{_RUN}, {_AP} SELECT 'audience_only' AS scheme, round(sum(ap) / 10, 6) AS value FROM aps")
def e4(spark, d):
    return V.mean_average_precision(cohort_run(spark, d), group_ratings(spark, d), N, S.source_items(spark, d), cutoff=CUT).withColumn("value", F.round("value", 6))


_SIL = """users_ AS (SELECT usr, count(*) AS n FROM audience GROUP BY 1),
inter_ AS (SELECT a.usr AS a, b.usr AS b, count(*) AS i FROM audience a JOIN audience b ON a.item_id = b.item_id AND a.usr <> b.usr GROUP BY 1, 2),
dist AS (SELECT x.usr AS a, y.usr AS b, 1 - coalesce(i, 0)::DOUBLE / (x.n + y.n - coalesce(i, 0))::DOUBLE AS d FROM users_ x JOIN users_ y ON x.usr <> y.usr LEFT JOIN inter_ ON a = x.usr AND b = y.usr),
means_ AS (SELECT a, m.community AS ca, o.community AS cb, avg(d) AS v FROM dist JOIN members m ON m.usr = a JOIN members o ON o.usr = b GROUP BY 1, 2, 3),
sil AS (SELECT a, max(v) FILTER (WHERE ca = cb) AS x, min(v) FILTER (WHERE ca <> cb) AS y FROM means_ GROUP BY 1)"""


@register("e5", f"WITH {COHORT}, {PLANTED}, {_SIL} SELECT (SELECT count(*) FROM members) AS users, round(avg(CASE WHEN x IS NULL OR y IS NULL THEN 0 ELSE (y - x) / greatest(x, y) END), 6) AS silhouette FROM sil")
def e5(spark, d):
    items, members = cohort_members(spark, d)
    return V.silhouette(members, V.user_distances(V.sampled_items(items)))


@register("e9", f"WITH {COHORT}, {S.SQL_SOURCES}, sizes AS (SELECT item_id, count(*) AS n FROM audience GROUP BY 1) SELECT query_id, sum(x.n * y.n)::BIGINT AS user_comparisons, (count(*) * 5)::BIGINT AS bucket_comparisons FROM sources s JOIN sizes x USING (item_id) JOIN sizes y ON y.item_id <> s.item_id GROUP BY 1")
def e9(spark, d):
    """Counted work: comparing users one by one against comparing five buckets."""
    sizes = items_of(spark, d, "cohort").groupBy("item_id").agg(F.count(F.lit(1)).alias("n"))
    asked = S.source_items(spark, d).join(sizes, "item_id").select("query_id", F.col("item_id").alias("asked"), F.col("n").alias("m"))
    return sizes.join(F.broadcast(asked), F.col("item_id") != F.col("asked")).groupBy("query_id").agg(F.sum(F.col("n") * F.col("m")).alias("user_comparisons"), (F.count(F.lit(1)) * 5).alias("bucket_comparisons"))


@register(
    "e11",
    f"""{BASE}, {S.SQL_SOURCES}, {APPROX}, {JACCARD}, gaps AS (SELECT approx - coalesce(jaccard, 0) AS gap FROM approx LEFT JOIN jac USING (query_id, item_id))
SELECT count(*) AS pairs, round(avg(gap), 6) AS mean, round(max(gap), 6) AS largest, round(min(gap), 6) AS least, round(quantile_cont(gap, 0.5), 6) AS median FROM gaps""",
)
def e11(spark, d):
    items, members = cohort_members(spark, d)
    queries = S.source_items(spark, d)
    return V.approximation_error(A.jaccard(queries, items), H.similarity(queries, H.histograms(items, members)))


@register("e10")
def e10(spark, d):
    """Space of vectors and table, and the update's cost."""
    rows, state, out = maintained(spark, d, 20, 1, "none")
    items, users = state.audience.select("item_id").distinct().count(), state.membership.count()
    return _rows(spark, [(items, users, items * 20 + users, float(M.update_cost(out[0])))], "items long, users long, space long, cost double")


def _timed(df) -> float:
    began = time.time()
    df.write.format("noop").mode("overwrite").save()
    return time.time() - began


@register("e7")
def e7(spark, d):
    """Seconds a recommendation, by scheme."""
    from tandem.registry import QUERIES

    return _rows(spark, [(s, _timed(QUERIES[s](spark, d)) / 10) for s in ("b1", "b2", "b3", "b3a", "b3b")], "scheme string, seconds double")


@register("e8")
def e8(spark, d):
    out = maintained(spark, d, 20, 4, "none")[2]
    return _rows(spark, [(o["month"], o["edges"], float(o["seconds"])) for o in out], "month int, edges long, seconds double")


# W0-W14 -------------------------------------------------------------------------


@register("w0", "SELECT * FROM (VALUES ('u1', 'u2', 2::BIGINT), ('u1', 'u4', 1), ('u3', 'u4', 2), ('u3', 'u5', 2), ('u4', 'u5', 2)) AS t(lo, hi, weight)")
def w0(spark, d):
    return A.interest_graph(A.audience(S.toy(spark)))[1]


register("w1", f"WITH {S.SQL_SOURCES} SELECT query_id, item_id FROM sources")(S.source_items)


@register("w2")
def w2(spark, d):
    """Three content measures on the same exact distances. Queries are edited copies
    (lines of text, or turns of talk, in another order); the original is the best
    answer, then its near copies. Runs are filled up to the same length."""
    scratch = Scratch(spark, "w2")
    runs = None
    docs = S.table(spark, d, "documents").filter("doc_id is not null").select(F.col("doc_id").alias("item_id"))
    talks = S.table(spark, d, "conversations").filter("conv_id is not null").groupBy(F.col("conv_id").alias("item_id")).agg(F.count(F.lit(1)).alias("turns"))
    long_talks = talks.orderBy(F.desc("turns"), "item_id").limit(10).select(F.row_number().over(_by("item_id")).alias("query_id"), "item_id")
    reports = None
    for name, listed, universe, asked in (("lines", L.doc_series(S.table(spark, d, "documents")), docs, copied_documents(spark, d)), ("dialog", L.talk_series(S.table(spark, d, "conversations")), talks, long_talks)):
        asked = scratch.keep(asked)
        queries = scratch.keep(asked.select("query_id", (-F.col("item_id") - 1).alias("item_id")))  # edited copies: negative ids
        table, key = ("documents", "doc_id") if name == "lines" else ("conversations", "conv_id")
        own = S.table(spark, d, table).join(F.broadcast(asked.select(F.col("item_id").alias(key))), key, "left_semi")  # ten items
        copies = L.flat_series(_reordered(L.cuboids_of(L.doc_series(own) if name == "lines" else L.talk_series(own))))
        base = asked.select("query_id", "item_id", F.lit(5).alias("base"))
        near = base.unionByName(near_truth(spark, d, asked)) if name == "lines" else base
        ratings = scratch.keep(V.simulate_ratings(near))
        scored = scratch.keep(L.scores(queries, listed, theta=0.2, asked=copies))
        runs = None
        for measure, label in (("mutual", "jaccard"), ("dtw", "dtw"), ("erp", "erp")):
            run = P.as_run(scored.filter(F.col(measure).isNotNull()), measure, f"{name}: {label}", 20)
            runs = run if runs is None else runs.unionByName(run)
        part = V.report(scratch.keep(P.filled(scratch.keep(runs), universe, queries, 20)), ratings, queries)
        reports = part if reports is None else reports.unionByName(part)
    return reports


def _reordered(cuboids):
    """Copies of items, under negative ids, whose segments stand in another order."""
    from pyspark.sql import Window as W

    order = W.partitionBy("item_id").orderBy(F.xxhash64("sig_no"), "sig_no")
    moved = cuboids.select("item_id", "sig_no").distinct().withColumn("place", F.row_number().over(order).cast("int"))
    return cuboids.join(moved, ["item_id", "sig_no"]).select((-F.col("item_id") - 1).alias("item_id"), F.col("place").alias("sig_no"), "v", "mu_num")


def copied_documents(spark, d):
    """Ten documents with the closest near copies that aren't equal, by their first
    line; as for all source items, short documents only."""
    docs = S.table(spark, d, "documents").filter("n_chars <= 20000").select(F.col("doc_id").alias("item_id"), "text")
    first = docs.withColumn("head", F.substring_index("text", "\n", 1)).groupBy("head").agg(F.min("item_id").alias("item_id"), F.countDistinct("text").alias("n")).filter("n > 1")
    return first.orderBy("n", "item_id").limit(10).select(F.row_number().over(_by("item_id")).alias("query_id"), "item_id")


def _by(c):
    from pyspark.sql import Window as W

    return W.orderBy(c)


def near_truth(spark, d, queries):
    j = F.col("j")
    return shingle_pairs(spark, d, queries).select("query_id", "item_id", F.when(j >= 0.99, 5).when(j >= 0.7, 5).when(j >= 0.3, 4).otherwise(2).alias("base"))


def text_content(cuboids, queries, theta=0.2):
    """Mutual matching of lines by the changes of the words' levels, on exact
    distances; a match has at least theta."""
    lines = Scratch(cuboids.sparkSession, "lines").keep(E.line_signatures(cuboids))
    counts = lines.groupBy("item_id").agg(F.count(F.lit(1)).alias("n"))
    return E.series(E.near_lines(queries, lines, theta), counts)


def _full(spark, d, scratch, runs, queries):
    """Runs of 20 parts a query, those without a score behind."""
    parts = S.table(spark, d, "part").select(F.col("p_partkey").alias("item_id"))
    return scratch.keep(P.filled(scratch.keep(runs), parts, queries, 20))


@register("w3")
def w3(spark, d):
    """Weight of the audience score from 0 to 1: both scores are made once."""
    return sweep(spark, d, [i / 10 for i in range(11)])


def sweep(spark, d, omegas):
    scratch = Scratch(spark, "sweep")
    queries = scratch.keep(S.source_items(spark, d))
    audience = A.jaccard(queries, items_of(spark, d, "cohort")).withColumnRenamed("jaccard", "audience")
    both = scratch.keep(P.fuse(doc_content(spark, d, queries), audience).select("query_id", "item_id", "content", "audience"))
    ratings = scratch.keep(V.simulate_ratings(truth(spark, d, queries)))
    each = both.withColumn("omega", F.explode(F.array(*[F.lit(w) for w in omegas])))
    scored = each.withColumn("score", F.round((1 - F.col("omega")) * F.col("content") + F.col("omega") * F.col("audience"), 9))
    from pyspark.sql import Window as W

    rank = F.row_number().over(W.partitionBy("omega", "query_id").orderBy(F.desc("score"), "item_id"))
    run = scored.withColumn("rank", rank).filter("rank <= 20").select(F.format_string("%.1f", "omega").alias("scheme"), "query_id", "rank", "item_id", "score")
    return V.report(_full(spark, d, scratch, run, queries), ratings, queries)


def doc_content(spark, d, queries):
    return text_content(S.doc_lines(spark, d), queries)


@register("w4")
def w4(spark, d):
    """Number of communities from 20 to 80, from one hierarchy."""
    scratch = Scratch(spark, "w4")
    queries = scratch.keep(S.source_items(spark, d))
    items, nodes, edges = cohort_graph(spark, d)
    ranked = scratch.keep(C.hierarchy(nodes, edges))
    content = scratch.keep(doc_content(spark, d, queries))
    ratings = scratch.keep(V.simulate_ratings(truth(spark, d, queries)))
    runs = None
    for k in (20, 40, 60, 80):
        approx = H.similarity(queries, H.histograms(items, C.at_k(nodes, ranked, k))).withColumnRenamed("approx", "audience")
        run = P.as_run(P.fuse(content, approx), "fused", f"k={k}", 20)
        runs = run if runs is None else runs.unionByName(run)
    return V.report(_full(spark, d, scratch, runs, queries), ratings, queries)


@register("w5")
def w5(spark, d):
    """Four recommenders: content, audience, fused, multimodal with feedback."""
    scratch = Scratch(spark, "w5")
    queries = scratch.keep(S.source_items(spark, d))
    ratings = scratch.keep(V.simulate_ratings(truth(spark, d, queries)))
    content = scratch.keep(doc_content(spark, d, queries))
    audience = scratch.keep(A.jaccard(queries, items_of(spark, d, "cohort")).withColumnRenamed("jaccard", "audience"))
    runs = P.as_run(content, "content", "content_only", 20).unionByName(P.as_run(audience, "audience", "audience_only", 20)).unionByName(P.as_run(P.fuse(content, audience), "fused", "fused", 20))
    _, parts = X.modalities(spark, d)
    clicks = ratings.groupBy("query_id", "item_id").agg(F.avg("rating").alias("r")).filter("r > 4").select("query_id", "item_id")
    runs = runs.unionByName(P.multimodal(parts, clicks, 20))
    return V.report(_full(spark, d, scratch, runs, queries), ratings, queries)


@register("w6")
def w6(spark, d):
    """Effectiveness after one to four months of updates."""
    scratch = Scratch(spark, "w6")
    queries = scratch.keep(S.source_items(spark, d))
    content = scratch.keep(doc_content(spark, d, queries))
    ratings = scratch.keep(V.simulate_ratings(truth(spark, d, queries)))
    runs = None
    for carrier in ("none", "drift"):
        rows = scratch.keep(S.dated(spark, d, carrier))
        state = M.start_state(rows, S.SOURCE_START, S.SOURCE_END, 20)
        for m in range(4):
            start = S.SOURCE_END if m == 0 else MONTHS[m - 1]
            state, _ = M.maintain(state, M.new_connections(rows, start, MONTHS[m]))
            approx = H.similarity(queries, state.histogram).withColumnRenamed("approx", "audience")
            run = P.as_run(P.fuse(content, approx), "fused", f"{carrier}: months={m + 1}", 20)
            runs = run if runs is None else runs.unionByName(run)
    return V.report(_full(spark, d, scratch, runs, queries), ratings, queries)


def levels(spark, d, k=60):
    """For 25 to 100 % of the items: what is built before anyone asks, written once
    (audiences, histograms, chains, content scores), and the three levels as
    functions of it that answer all source items."""
    scratch = Scratch(spark, "levels")
    items, members = cohort_members(spark, d, k)
    items, members = scratch.keep(items), scratch.keep(members)
    queries = scratch.keep(S.source_items(spark, d))
    histograms, size = scratch.keep(H.histograms(items, members)), namehash.table_size(members.count())
    table, listed = scratch.keep(namehash.chains(members, size)), scratch.keep(L.flat_series(S.shipments(spark, d)))
    asked = scratch.keep(queries.join(items, "item_id").select("item_id", "user"))

    for share in (1, 2, 3, 4):
        part = lambda df, s=share: df.filter(F.col("item_id") % 4 < s).unionByName(df.filter(F.col("item_id") % 4 >= s).join(F.broadcast(queries.select("item_id")), "item_id", "left_semi"))
        some, rows, sparse = scratch.keep(part(items)), scratch.keep(part(listed)), scratch.keep(part(histograms))
        content = lambda r=rows: L.scores(queries, r, ("mutual",)).filter("mutual is not null").withColumnRenamed("mutual", "content")

        def vectors(look_up, sparse=sparse):
            found = look_up(asked.select("user").distinct())
            own = H.histograms(asked, found.select("user", "community"))
            return H.similarity(queries, sparse.join(F.broadcast(queries.select("item_id")), "item_id", "left_anti").unionByName(own)).withColumnRenamed("approx", "audience")

        yield share * 25, {
            "content": content,
            "exact": lambda s=some: A.jaccard(queries, s).withColumnRenamed("jaccard", "audience"),
            "histogram": lambda v=vectors: v(lambda users: namehash.lookup_scan(users, members)),
            "hashed": lambda v=vectors: v(lambda users: namehash.lookup(users, table, size)),
        }, (some, queries, asked, members, table, size)


@register("w7")
def w7(spark, d):
    """The three levels of optimisation by share of items: seconds a recommendation
    (its audience part; the content part is the same for all), and the comparisons
    of users or names, those of look-ups counted while they run."""
    rows = []
    for percent, score, (some, queries, asked, members, table, size) in levels(spark, d):
        for level in ("exact", "histogram", "hashed"):
            _timed(score[level]())  # warm
        seconds = {level: min(_timed(score[level]()) for _ in range(2)) / 10 for level in ("exact", "histogram", "hashed")}
        n = {r["item_id"]: r["n"] for r in queries.join(some, "item_id").groupBy("item_id").agg(F.count(F.lit(1)).alias("n")).collect()}  # ten items
        total, count = some.count(), some.select("item_id").distinct().count()
        compared = lambda found: int(found.agg(F.coalesce(F.sum("compared"), F.lit(0))).first()[0])
        work = {"exact": sum(n.values()) * total, "histogram": count * 10 * 60 + compared(namehash.lookup_scan(asked.select("user"), members)), "hashed": count * 10 * 60 + compared(namehash.lookup(asked.select("user"), table, size))}
        rows += [(percent, level, float(seconds[level]), int(work[level])) for level in work]
    return _rows(spark, rows, "percent int, level string, seconds double, comparisons long")


@register("w8")
def w8(spark, d):
    """Seconds a recommendation of the hashed fused scheme and of content alone, by
    share of items, on what is built before."""
    rows = []
    for percent, score, _ in levels(spark, d):
        alone = lambda c=score["content"]: P.as_run(c(), "content", "content_only", 10)
        fused = lambda c=score["content"], a=score["hashed"]: P.as_run(P.fuse(c(), a()), "fused", "fused_hashed", 10)
        for scheme, run in (("content_only", alone), ("fused_hashed", fused)):
            _timed(run())
            rows.append((percent, scheme, float(min(_timed(run()) for _ in range(2)) / 10)))
    return _rows(spark, rows, "percent int, scheme string, seconds double")


@register("w9")
def w9(spark, d):
    """Maintenance against building anew, after one to four months."""
    rows, _, out = maintained(spark, d, 20, 4, "none")
    found = []
    for o in out:
        began = time.time()
        M.rebuild(rows, MONTHS[o["month"] - 1], 20).write.format("noop").mode("overwrite").save()
        found.append((o["month"], o["edges"], float(o["seconds"]), time.time() - began, float(M.update_cost(o))))
    return _rows(spark, found, "month int, edges long, maintain_s double, rebuild_s double, cost double")


@register("w10")
def w10(spark, d):
    """Silhouette of extraction and of spectral clustering, for several k."""
    items, nodes, edges = cohort_graph(spark, d)
    scratch = Scratch(spark, "w10")
    distances = scratch.keep(V.user_distances(V.sampled_items(items)))
    ranked = scratch.keep(C.hierarchy(nodes, edges))
    parts = None
    for k in (5, 20, 60):
        for name, members in (("extraction", C.at_k(nodes, ranked, k)), ("spectral", C.spectral(nodes, edges, k))):
            part = V.silhouette(members, distances).select(F.lit(k).alias("k"), F.lit(name).alias("method"), "users", "silhouette")
            parts = part if parts is None else parts.unionByName(part)
    return parts


@register("w11")
def w11(spark, d):
    """The three rules of fusion."""
    scratch = Scratch(spark, "w11")
    queries = scratch.keep(S.source_items(spark, d))
    content = scratch.keep(doc_content(spark, d, queries))
    audience = scratch.keep(A.jaccard(queries, items_of(spark, d, "cohort")).withColumnRenamed("jaccard", "audience"))
    ratings = scratch.keep(V.simulate_ratings(truth(spark, d, queries)))
    runs = None
    for rule in ("weighted", "average", "max"):
        run = P.as_run(P.fuse(content, audience, rule=rule), "fused", rule, 20)
        runs = run if runs is None else runs.unionByName(run)
    return V.report(_full(spark, d, scratch, runs, queries), ratings, queries)


@register("w12")
def w12(spark, d):
    """Edits of ten documents: lines in another order, a line lost, all levels
    raised; the similarity of the edited to the original."""
    scratch = Scratch(spark, "w12")
    queries = scratch.keep(copied_documents(spark, d))
    words = scratch.keep(S.doc_words(spark, d).join(queries.select("item_id"), "item_id", "left_semi"))
    from pyspark.sql import Window as W

    order = W.partitionBy("item_id").orderBy(F.xxhash64("sig_no"), "sig_no")
    moved = words.select("item_id", "sig_no").distinct().withColumn("new", F.row_number().over(order).cast("int"))
    edits = {
        "same": words,
        "shuffled": words.join(moved, ["item_id", "sig_no"]).select("item_id", F.col("new").alias("sig_no"), "word_no", "level"),
        "dropped": words.join(moved.filter("new = 1"), ["item_id", "sig_no"], "left_anti"),
        "raised": words.withColumn("level", F.col("level") + 40),
    }

    def cuboids(rows):
        v = F.col("level") - F.lag("level").over(W.partitionBy("item_id", "sig_no").orderBy("word_no"))
        return rows.withColumn("v", v.cast("long")).filter("v is not null").groupBy("item_id", "sig_no", "v").agg(F.count(F.lit(1)).alias("mu_num"))

    base = cuboids(words)
    parts = None
    for name, rows in edits.items():
        both = base.unionByName(cuboids(rows).withColumn("item_id", F.col("item_id") + 10_000_000))
        own = text_content(both, queries).filter(F.col("item_id") >= 10_000_000).join(queries.select("query_id", (F.col("item_id") + 10_000_000).alias("item_id")), ["query_id", "item_id"])
        part = own.agg(F.count(F.lit(1)).alias("documents"), F.round(F.avg("content"), 6).alias("similarity")).select(F.lit(name).alias("edit"), "documents", "similarity")
        parts = part if parts is None else parts.unionByName(part)
    return parts


@register("w13", "SELECT item_id AS query_id, doc_id AS item_id FROM benchmark b JOIN documents d ON contains(d.text, b.text)")
def w13(spark, d):
    """Documents that hold a passage word for word. They meet by the passage's second
    to fourth word, which stand whole in any text that holds it; passages of fewer
    than five words are looked for in every text."""
    passages = S.table(spark, d, "benchmark").filter("text is not null and text <> ''").select(F.col("item_id").alias("query_id"), F.col("text").alias("passage"), F.split("text", r"\s+").alias("p"))
    docs = S.table(spark, d, "documents").filter("text is not null").select(F.col("doc_id").alias("item_id"), "text", F.split("text", r"\s+").alias("w"))
    docs = Scratch(spark, "w13").keep(docs)  # written, or the words would be split again for every key
    gram = lambda words, at: F.xxhash64(F.array_join(F.slice(words, at, F.lit(3)), " "))
    keyed = passages.filter(F.size("p") >= 5).select("query_id", "passage", gram("p", F.lit(2)).alias("key"))
    grams = docs.filter(F.size("w") >= 3).select("item_id", F.explode(F.array_distinct(F.transform(F.sequence(F.lit(1), F.size("w") - 2), lambda i: gram("w", i)))).alias("key"))
    met = grams.join(keyed, "key").select("query_id", "item_id", "passage").join(docs.select("item_id", "text"), "item_id")
    short = docs.join(passages.filter(F.size("p") < 5), F.contains("text", "passage"))
    return met.filter(F.contains("text", "passage")).select("query_id", "item_id").unionByName(short.select("query_id", "item_id"))


@register("w13_recall")
def w13_recall(spark, d):
    """Share of the documents that hold a passage which a search by shared runs of
    five words ranks among its first K."""
    scratch = Scratch(spark, "w13")
    words = lambda c: F.filter(F.split(F.lower(c), r"\s+"), lambda w: w != "")
    grams = F.array_distinct(F.transform(F.sequence(F.lit(1), F.greatest(F.size("w") - 4, F.lit(1))), lambda i: F.xxhash64(F.array_join(F.slice("w", i, F.lit(5)), " "))))
    runs = lambda rows: scratch.keep(rows).filter(F.size("w") > 0).select("item_id", F.explode(grams).alias("x"))
    passages = runs(S.table(spark, d, "benchmark").filter("text is not null").select("item_id", words("text").alias("w"))).withColumnRenamed("item_id", "query_id")
    docs = runs(S.table(spark, d, "documents").filter("text is not null").select(F.col("doc_id").alias("item_id"), words("text").alias("w")))
    scores = docs.join(passages, "x").groupBy("query_id", "item_id").agg(F.count(F.lit(1)).cast("double").alias("shared"))
    run = scratch.keep(P.as_run(scores, "shared", "runs", 20))
    wanted = scratch.keep(w13(spark, d).distinct())
    hits = wanted.join(run, ["query_id", "item_id"], "left").withColumn("k", F.explode(F.array(F.lit(1), F.lit(5), F.lit(20))))
    return hits.groupBy("k").agg(F.count(F.lit(1)).alias("wanted"), F.count_if(F.col("rank") <= F.col("k")).alias("found"))


@register("w14")
def w14(spark, d):
    """Index against scan: recall, and the distances that each needs."""
    scratch = Scratch(spark, "w14")
    candidates, truth_rows = scratch.keep(X.m20(spark, d)), scratch.keep(X.b1(spark, d))
    n = X.counts(X.wide(spark, d))
    total = scratch.keep(n).agg(F.sum("n").alias("all")).first()["all"]
    asked = S.source_items(spark, d).join(n, "item_id").select("query_id", F.col("n").alias("m"))
    from tandem.operators.zindex import recall

    parts = None
    for limit in (50, 200, 800):
        some = candidates.filter(F.col("rank") <= limit)
        work = some.join(n, "item_id").join(asked, "query_id").agg(F.sum(F.col("n") * F.col("m")).alias("distances"))
        full = asked.agg((F.sum("m") * total).alias("scan"))
        part = recall(some, truth_rows).agg(F.sum("found").alias("found"), F.sum("wanted").alias("wanted")).crossJoin(work).crossJoin(full)
        part = part.select(F.lit(limit).alias("candidates"), "found", "wanted", "distances", "scan")
        parts = part if parts is None else parts.unionByName(part)
    return parts


del MEMBERS_SQL, PURCHASE
