"""Queries of M22-M36 and their SQL."""

from __future__ import annotations

from pyspark.sql import functions as F

from tandem.operators import audience as A
from tandem.operators import communities as C
from tandem.operators import histogram as H
from tandem.operators import namehash as N
from tandem.plans import community_sql as Q
from tandem.registry import register
from tandem.sources import carriers as S
from tandem.sources.scratch import Scratch

K = 5
COHORT, PURCHASE = S.SQL_AUDIENCE["cohort"], S.SQL_AUDIENCE["purchase"]
#: At this k the communities of the cohort carrier are its planted groups.
PLANTED = """members AS (
  SELECT usr, CAST(dense_rank() OVER (ORDER BY first_) AS INT) AS community FROM (
    SELECT usr, min(usr) OVER (PARTITION BY CAST(split_part(usr, '-', 1) AS INT) % 5) AS first_ FROM (SELECT DISTINCT usr FROM audience)))"""
HIST = """hist AS (SELECT item_id, coalesce(community, 0) AS community, count(*) AS cnt FROM audience LEFT JOIN members USING (usr) GROUP BY 1, 2)"""
SIZES = "sizes AS (SELECT item_id, count(*) AS n FROM audience GROUP BY 1)"
JACCARD = f"""{SIZES}, shared AS (
  SELECT query_id, s.item_id AS asked, b.item_id, count(*) AS inter FROM sources s JOIN audience a USING (item_id) JOIN audience b ON a.usr = b.usr AND b.item_id <> s.item_id GROUP BY 1, 2, 3),
jac AS (SELECT query_id, shared.item_id, inter, y.n + x.n - inter AS uni, inter::DOUBLE / (y.n + x.n - inter)::DOUBLE AS jaccard
  FROM shared JOIN sizes x ON x.item_id = asked JOIN sizes y ON y.item_id = shared.item_id)"""


def items_of(spark, d, name):
    return A.audience(S.load(spark, d, name))


def cohort_graph(spark, d):
    scratch = Scratch(spark, "cohort")
    items = scratch.keep(items_of(spark, d, "cohort"))
    nodes, edges = A.interest_graph(items)
    return items, scratch.keep(nodes), scratch.keep(edges)


def cohort_members(spark, d, k=K, method="forest"):
    items, nodes, edges = cohort_graph(spark, d)
    return items, Scratch(spark, "members").keep(C.extract(nodes, edges, k, method))


register("m22", f"WITH {PURCHASE} SELECT item_id, usr AS \"user\" FROM audience")(lambda spark, d: items_of(spark, d, "purchase"))
register("m22_no_owner", f"WITH {S._ROWS} SELECT DISTINCT item_id, c_name AS \"user\" FROM rows_")(lambda spark, d: A.audience(S.load(spark, d, "purchase"), include_owner=False))


@register("m23", f"WITH {PURCHASE}, {S.SQL_SOURCES}, {JACCARD} SELECT query_id, item_id, inter, uni, round(jaccard, 6) AS jaccard FROM jac")
def m23(spark, d):
    rows = A.jaccard(S.source_items(spark, d), items_of(spark, d, "purchase"))
    return rows.withColumn("jaccard", F.round("jaccard", 6))


@register(
    "m23b",
    f"""WITH {COHORT}, {SIZES}, met AS (
  SELECT a.item_id AS a, b.item_id AS b, count(*) AS inter FROM audience a JOIN audience b ON a.usr = b.usr AND a.item_id < b.item_id GROUP BY 1, 2)
SELECT a, b, inter, x.n + y.n - inter AS uni FROM met JOIN sizes x ON x.item_id = a JOIN sizes y ON y.item_id = b WHERE inter * 2 >= (x.n + y.n - inter)""",
)
def m23b(spark, d):
    return A.jaccard_self_join(items_of(spark, d, "cohort"), 1, 2)


@register(
    "m23c",
    f"""WITH {PURCHASE}, {S.SQL_SOURCES}, {JACCARD} SELECT query_id, jac.item_id, inter, uni, x.n * y.n AS compared
FROM jac JOIN sources s USING (query_id) JOIN sizes x ON x.item_id = s.item_id JOIN sizes y ON y.item_id = jac.item_id""",
)
def m23c(spark, d):
    return A.jaccard_nested(S.source_items(spark, d), items_of(spark, d, "purchase"))


EDGES_SQL = f"WITH {COHORT}, {S.SQL_EDGES} SELECT lo, hi, weight FROM edges"
register("m24", EDGES_SQL)(lambda spark, d: A.interest_graph(items_of(spark, d, "cohort"))[1])
register("m24b_salted", EDGES_SQL)(lambda spark, d: A.interest_graph(items_of(spark, d, "cohort"), salts=4)[1])


@register(
    "m24b_bounded",
    f"""WITH {COHORT}, kept AS (SELECT * FROM audience WHERE item_id IN (SELECT item_id FROM audience GROUP BY 1 HAVING count(*) <= 12))
SELECT a.usr AS lo, b.usr AS hi, count(*) AS weight FROM kept a JOIN kept b ON a.item_id = b.item_id AND a.usr < b.usr GROUP BY 1, 2 HAVING count(*) >= 2""",
)
def m24b_bounded(spark, d):
    return A.interest_graph(items_of(spark, d, "cohort"), min_weight=2, max_audience=12)[1]


@register("m24b_left_out", f"WITH {COHORT}, n AS (SELECT count(*) AS n FROM audience GROUP BY item_id) SELECT count(*) AS items, coalesce(sum(n * (n - 1) // 2), 0)::BIGINT AS pairs FROM n WHERE n > 12")
def m24b_left_out(spark, d):
    return A.left_out(items_of(spark, d, "cohort"), 12)


REACH = """both_ AS (SELECT lo AS x, hi AS y FROM {e} UNION ALL SELECT hi, lo FROM {e}),
reach(u, v) AS (SELECT usr, usr FROM (SELECT DISTINCT usr FROM audience) UNION SELECT reach.u, both_.y FROM reach JOIN both_ ON reach.v = both_.x),
found AS (SELECT u AS usr, min(v) AS component FROM reach GROUP BY 1)"""


def _recursive(sql: str) -> str:
    return "WITH RECURSIVE " + sql


@register("m25", _recursive(f"{S.SQL_AUDIENCE['nation_brand']}, {S.SQL_EDGES}, {REACH.format(e='edges')} SELECT usr AS \"user\", component FROM found"))
def m25(spark, d):
    scratch = Scratch(spark, "m25")
    nodes, edges = A.interest_graph(scratch.keep(items_of(spark, d, "nation_brand")))
    return C.components(nodes, edges, local_limit=0)


def members_sql(k: int) -> str:
    return f"{Q.cohort_members(k)} SELECT usr AS \"user\", community FROM members"


MEMBERS_SQL = members_sql(K)
for method in ("forest", "boruvka", "delete"):
    register(f"m26_{method}", MEMBERS_SQL)(lambda spark, d, m=method: cohort_members(spark, d, K, m)[1])
for k in (20, 60):  # where the planted groups are cut further, and single users come off
    register(f"m26_k{k}", members_sql(k))(lambda spark, d, k=k: cohort_members(spark, d, k)[1])
    register(f"m26_k{k}_boruvka", members_sql(k))(lambda spark, d, k=k: cohort_members(spark, d, k, "boruvka")[1])
register("m28", MEMBERS_SQL)(lambda spark, d: cohort_members(spark, d)[1])


@register("m26_toy", "SELECT k, usr AS \"user\", community FROM (VALUES (2, 'u1', 1), (2, 'u2', 1), (2, 'u3', 2), (2, 'u4', 2), (2, 'u5', 2), (3, 'u1', 1), (3, 'u2', 2), (3, 'u3', 3), (3, 'u4', 3), (3, 'u5', 3)) AS t(k, usr, community)")
def m26_toy(spark, d):
    nodes, edges = A.interest_graph(A.audience(S.toy(spark)))
    ranked = Scratch(spark, "toy").keep(C.hierarchy(nodes, edges))
    return C.at_k(nodes, ranked, 2).select(F.lit(2).alias("k"), "user", "community").unionByName(C.at_k(nodes, ranked, 3).select(F.lit(3).alias("k"), "user", "community"))


@register(
    "m26_more_pieces",
    _recursive(f"{S.SQL_AUDIENCE['nation_brand']}, {S.SQL_EDGES}, {REACH.format(e='edges')} SELECT usr AS \"user\", CAST(dense_rank() OVER (ORDER BY component) AS INT) AS community FROM found"),
)
def m26_more_pieces(spark, d):
    """More pieces to begin with than k: nothing is deleted."""
    scratch = Scratch(spark, "pieces")
    nodes, edges = A.interest_graph(scratch.keep(items_of(spark, d, "nation_brand")))
    return C.extract(scratch.keep(nodes), scratch.keep(edges), 20)


@register("m26b", _recursive(f"{COHORT}, {S.SQL_EDGES}, heavy AS (SELECT * FROM edges WHERE weight >= 12), {REACH.format(e='heavy')} SELECT usr AS \"user\", CAST(dense_rank() OVER (ORDER BY component) AS INT) AS community FROM found"))
def m26b(spark, d):
    _, nodes, edges = cohort_graph(spark, d)
    return C.communities_at_weight(nodes, edges, 12)


@register("m26c", f"{Q.COHORT} SELECT lo, hi, weight, cut_rank FROM tree")
def m26c(spark, d):
    """The whole hierarchy: forest edges in the order of deletion."""
    _, nodes, edges = cohort_graph(spark, d)
    return C.hierarchy(nodes, edges)


@register(
    "m27",
    f"{Q.cohort_members(K)} SELECT min(weight) AS w, count(*) AS edges FROM ranked, cut{K} c WHERE ranked.r > c.r",
)
def m27(spark, d):
    _, nodes, edges = cohort_graph(spark, d)
    ranked = Scratch(spark, "m27").keep(C.hierarchy(nodes, edges))
    return C.surviving(edges, C.last_cut(ranked, nodes, K)).agg(F.min("weight").alias("w"), F.count(F.lit(1)).alias("edges"))


BASE = f"WITH {COHORT}, {PLANTED}, {HIST}"


@register("m29_sparse", f"{BASE} SELECT item_id, community, cnt FROM hist")
def m29_sparse(spark, d):
    return H.histograms(*cohort_members(spark, d))


@register("m29_array", f"{BASE} SELECT item_id, " + " || ',' || ".join(f"coalesce(sum(cnt) FILTER (WHERE community = {c}), 0)::BIGINT::VARCHAR" for c in range(K + 1)) + " AS hist FROM hist GROUP BY 1")
def m29_array(spark, d):
    rows = H.as_array(H.histograms(*cohort_members(spark, d)), K)
    return rows.select("item_id", F.concat_ws(",", F.transform("hist", lambda x: x.cast("string"))).alias("hist"))


@register("m29_wide", f"{BASE} SELECT item_id, " + ", ".join(f"coalesce(sum(cnt) FILTER (WHERE community = {c}), 0)::BIGINT AS d{c}" for c in range(K + 1)) + " FROM hist GROUP BY 1")
def m29_wide(spark, d):
    return H.as_columns(H.histograms(*cohort_members(spark, d)), K)


APPROX = """hsize AS (SELECT item_id, sum(cnt)::BIGINT AS n FROM hist GROUP BY 1), lows AS (
  SELECT query_id, s.item_id AS asked, b.item_id, sum(least(a.cnt, b.cnt))::BIGINT AS low FROM sources s JOIN hist a USING (item_id) JOIN hist b ON a.community = b.community AND b.item_id <> s.item_id GROUP BY 1, 2, 3),
approx AS (SELECT query_id, lows.item_id, low::DOUBLE / (x.n + y.n - low)::DOUBLE AS approx FROM lows JOIN hsize x ON x.item_id = asked JOIN hsize y ON y.item_id = lows.item_id)"""
APPROX_SQL = f"{BASE}, {S.SQL_SOURCES}, {APPROX} SELECT query_id, item_id, round(approx, 6) AS approx FROM approx"


@register("m30_sparse", APPROX_SQL)
def m30_sparse(spark, d):
    rows = H.similarity(S.source_items(spark, d), H.histograms(*cohort_members(spark, d)))
    return rows.withColumn("approx", F.round("approx", 6))


@register("m30_wide", APPROX_SQL)
def m30_wide(spark, d):
    wide = H.as_columns(H.histograms(*cohort_members(spark, d)), K)
    return H.similarity_wide(S.source_items(spark, d), wide, K).withColumn("approx", F.round("approx", 6))


@register("m30_array", APPROX_SQL)
def m30_array(spark, d):
    arrays = H.as_array(H.histograms(*cohort_members(spark, d)), K)
    return H.similarity_array(S.source_items(spark, d), arrays).withColumn("approx", F.round("approx", 6))


@register(
    "m31",
    f"""WITH {COHORT}, {S.SQL_SOURCES}, {JACCARD}, ranked AS (SELECT *, CAST(row_number() OVER (PARTITION BY query_id ORDER BY jaccard DESC, item_id) AS INT) AS rank FROM jac)
SELECT query_id, rank, item_id, round(jaccard, 6) AS jaccard FROM ranked WHERE rank <= 10""",
)
def m31(spark, d):
    items, members = cohort_members(spark, d)
    queries = S.source_items(spark, d)
    bounds = H.similarity(queries, H.histograms(items, members))
    return A.audience_topk(queries, items, bounds, 10).withColumn("jaccard", F.round("jaccard", 6))


HASH = "CAST(list_reduce(list_prepend(7::BIGINT, list_transform(string_split(usr, ''), lambda c: ascii(c)::BIGINT)), lambda h, c: xor(h, ((h << 5) + (h >> 2) + c) & 4294967295)) % 257 AS INT)"
NAMES = f"""names_ AS (SELECT c_name AS usr, CAST(c_custkey % 60 + 1 AS INT) AS community FROM customer UNION ALL SELECT s_name, CAST(s_suppkey % 60 + 1 AS INT) FROM supplier),
hashed AS (SELECT usr, community, {HASH} AS bucket FROM names_),
placed AS (SELECT *, row_number() OVER (PARTITION BY bucket ORDER BY usr) AS pos FROM hashed)"""
SIZE = 257


def names(spark, d):
    """All names with a stand-in community each (their key modulo 60)."""
    customers = S.table(spark, d, "customer").select(F.col("c_name").alias("user"), (F.col("c_custkey") % 60 + 1).cast("int").alias("community"))
    return customers.unionByName(S.table(spark, d, "supplier").select(F.col("s_name").alias("user"), (F.col("s_suppkey") % 60 + 1).cast("int").alias("community")))


@register("m32", f"WITH {NAMES} SELECT usr AS \"user\", bucket FROM hashed")
def m32(spark, d):
    return names(spark, d).select("user", N.name_hash(F.col("user"), SIZE).alias("bucket"))


@register("m33", f"WITH {NAMES} SELECT bucket, CAST(pos AS INT) AS pos, usr AS key, community FROM placed")
def m33(spark, d):
    return N.chains(names(spark, d), SIZE).select("bucket", F.inline("chain"))


@register("m34", f"WITH {NAMES} SELECT usr AS \"user\", community, CAST(pos AS INT) AS compared FROM placed")
def m34(spark, d):
    rows = names(spark, d)
    return N.lookup(rows.select("user"), N.chains(rows, SIZE), SIZE)


@register("m34b", f"WITH {NAMES} SELECT usr AS \"user\", community, row_number() OVER (ORDER BY community, usr) AS compared FROM names_")
def m34b(spark, d):
    rows = names(spark, d)
    return N.lookup_scan(rows.select("user"), rows)


register("m34c", f"WITH {NAMES} SELECT usr AS \"user\", community FROM names_")(lambda spark, d: N.lookup_join(names(spark, d).select("user"), names(spark, d)))


@register(
    "m35",
    f"""WITH {NAMES}, b AS (SELECT count(*) AS n FROM hashed GROUP BY bucket)
SELECT sum(n)::BIGINT AS users, count(*) AS used, max(n) AS longest, round(sum(n)::DOUBLE / 257, 6) AS load,
       round(sum(n * (n + 1) / 2)::DOUBLE / sum(n)::DOUBLE, 6) AS compared, round(sum(n * n)::DOUBLE / (sum(n)::DOUBLE / 257) - sum(n)::DOUBLE, 6) AS chi_square FROM b""",
)
def m35(spark, d):
    rows = N.chain_stats(N.chains(names(spark, d), SIZE), SIZE)
    return rows.select("users", "used", "longest", *[F.round(c, 6).alias(c) for c in ("load", "compared", "chi_square")])


@register("m36", f"WITH {COHORT} SELECT count(DISTINCT item_id) * 60 + count(DISTINCT usr) AS entries FROM audience")
def m36(spark, d):
    return items_of(spark, d, "cohort").agg((F.countDistinct("item_id") * 60 + F.countDistinct("user")).alias("entries"))
