"""Queries of M1-M21, M48-M54, B1-B6 and their SQL. Content scores run on the
shipments carrier, whose signatures are integers, for ten source items against
all items; audience scores on all purchases."""

from __future__ import annotations

import pandas as pd
from pyspark.sql import Window as W
from pyspark.sql import functions as F

from tandem.operators import alignment as L
from tandem.operators import audience as A
from tandem.operators import content as T
from tandem.operators import emd as E
from tandem.operators import histogram as H
from tandem.operators import namehash as N
from tandem.operators import zindex as Z
from tandem.plans import fusion as P
from tandem.plans.catalog_audience import BASE, COHORT, HASH, JACCARD, PURCHASE, SIZE, cohort_members, items_of
from tandem.registry import register
from tandem.sources import carriers as S
from tandem.sources.scratch import Scratch

LOW, HIGH = -10, 10
N_POINTS = HIGH - LOW
TOP = 10
WIDTH = 4.0


def wide(spark, d):
    return E.cumulative(S.shipments(spark, d), LOW, HIGH)


def counts(cuboids):
    return cuboids.select("item_id", "sig_no").distinct().groupBy("item_id").agg(F.count(F.lit(1)).alias("n"))


def content(spark, d, matching="mutual", queries=None):
    rows = wide(spark, d)
    pairs = E.signature_pairs(S.source_items(spark, d) if queries is None else queries, rows, N_POINTS)
    return E.series(pairs, counts(rows), matching)


_C = ", ".join(f"coalesce(sum(mu_num) FILTER (WHERE v <= {LOW + t}), 0) AS c{t}" for t in range(N_POINTS))
_EMD = " + ".join(f"abs(l.c{t} * r.mass - r.c{t} * l.mass)" for t in range(N_POINTS))
SHIP = f"""{S.SQL_SHIPMENTS}, wide AS (SELECT item_id, sig_no, sum(mu_num) AS mass, sum(v * mu_num) AS moment, {_C} FROM cuboids GROUP BY 1, 2),
counts AS (SELECT item_id, count(*) AS n FROM wide GROUP BY 1)"""
PAIRS = f"""pairs AS (
  SELECT s.query_id, s.item_id AS asked, r.item_id, l.sig_no AS left_sig, r.sig_no AS right_sig,
         1.0::DOUBLE / (1.0::DOUBLE + ({_EMD})::DOUBLE / (l.mass * r.mass)::DOUBLE) AS simc,
         abs(l.moment::DOUBLE / l.mass::DOUBLE - r.moment::DOUBLE / r.mass::DOUBLE) AS apart
  FROM sources s JOIN wide l ON l.item_id = s.item_id JOIN wide r ON r.item_id <> s.item_id)"""
_CHOSEN = {
    "all": "SELECT *, (simc >= 1)::INT AS m FROM pairs",
    "best": "SELECT *, 1 AS m FROM (SELECT *, row_number() OVER (PARTITION BY query_id, item_id, left_sig ORDER BY simc DESC, right_sig) AS r FROM pairs) WHERE r = 1",
    "mutual": "SELECT *, 1 AS m FROM (SELECT *, row_number() OVER (PARTITION BY query_id, item_id, left_sig ORDER BY simc DESC, right_sig) AS r, row_number() OVER (PARTITION BY query_id, item_id, right_sig ORDER BY simc DESC, left_sig) AS s FROM pairs) WHERE r = 1 AND s = 1",
}


def content_sql(matching="mutual"):
    return f"""chosen AS ({_CHOSEN[matching]}), content AS (
  SELECT query_id, c.item_id, sum(simc) / (any_value(x.n) + any_value(y.n) - sum(m))::DOUBLE AS content, sum(m)::BIGINT AS matches
  FROM chosen c JOIN counts x ON x.item_id = asked JOIN counts y ON y.item_id = c.item_id GROUP BY query_id, asked, c.item_id)"""


HEAD = f"WITH {SHIP}, {S.SQL_SOURCES}, {PAIRS}"


def ranked_sql(source: str, score: str, scheme: str, k: int = TOP) -> str:
    return f"""SELECT '{scheme}' AS scheme, query_id, rank, item_id, score FROM (
  SELECT query_id, item_id, round({score}, 9) AS score, CAST(row_number() OVER (PARTITION BY query_id ORDER BY round({score}, 9) DESC, item_id) AS INT) AS rank FROM {source}) WHERE rank <= {k}"""


# M1-M8 -----------------------------------------------------------------------

_CHANGE = """frames AS (SELECT vec_id // 5 AS item_id, CAST(vec_id % 5 AS INT) AS frame_no, embedding::DOUBLE[] AS x FROM embeddings),
moved AS (SELECT item_id, frame_no, list_sum(list_transform(list_zip(x, lag(x) OVER w), lambda p: abs(p[1] - p[2]))) / 64.0 AS change, lag(frame_no) OVER w AS prev FROM frames WINDOW w AS (PARTITION BY item_id ORDER BY frame_no))"""


@register("m1", f"""WITH {_CHANGE}, numbered AS (SELECT *, CAST(sum(CASE WHEN prev IS NOT NULL AND change > 0.139 THEN 1 ELSE 0 END) OVER (PARTITION BY item_id ORDER BY frame_no) AS INT) AS seg_no FROM moved)
SELECT item_id, seg_no, min(frame_no) AS first_frame, max(frame_no) AS last_frame FROM numbered GROUP BY 1, 2""")
def m1(spark, d):
    return T.detect_cuts(S.grid(spark, d), "fixed", threshold=0.139)


def segments_sql(alpha: float) -> str:
    """seg: frames with the number of their segment, by the adaptive threshold."""
    return f"""{_CHANGE}, around AS (SELECT *, avg(change) OVER w AS m, stddev_pop(change) OVER w AS s FROM moved WINDOW w AS (PARTITION BY item_id ORDER BY frame_no ROWS BETWEEN 5 PRECEDING AND 5 FOLLOWING)),
seg AS (SELECT item_id, frame_no, CAST(sum(CASE WHEN change > m + {alpha}::DOUBLE * s THEN 1 ELSE 0 END) OVER (PARTITION BY item_id ORDER BY frame_no) AS INT) AS seg_no FROM around),
placed AS (SELECT item_id, seg_no, frame_no, x, row_number() OVER k - 1 AS place, count(*) OVER (PARTITION BY item_id, seg_no) AS size, lead(x) OVER k AS following
  FROM seg JOIN frames USING (item_id, frame_no) WINDOW k AS (PARTITION BY item_id, seg_no ORDER BY frame_no))"""


@register("m1_adaptive", f"WITH {segments_sql(1.0)} SELECT item_id, seg_no, min(frame_no) AS first_frame, max(frame_no) AS last_frame FROM seg GROUP BY 1, 2")
def m1_adaptive(spark, d):
    return T.detect_cuts(S.grid(spark, d), alpha=1.0)


@register("m2", f'WITH {segments_sql(1.0)} SELECT item_id, seg_no, frame_no, 8::INT AS "rows", 8::INT AS cols FROM placed WHERE place = (size - 1) // 2')
def m2(spark, d):
    frames = S.grid(spark, d)
    return T.select_keyframes(frames, T.detect_cuts(frames, alpha=1.0), "middle").drop("intensity")


@register("m3", f"WITH {segments_sql(1.0)} SELECT item_id, seg_no, CAST(place AS INT) AS gram_no, frame_no AS first_frame, 2::INT AS frames, round(list_sum(x) + list_sum(coalesce(following, x)), 6) AS total FROM placed WHERE place <= size - 2 OR (place = 0 AND size < 2)")
def m3(spark, d):
    """Pairs of consecutive keyframes; their number and their summed intensities."""
    frames = S.grid(spark, d)
    total = F.aggregate(F.flatten("frames"), F.lit(0.0), lambda s, x: s + x)
    grams = T.qgrams(T.select_keyframes(frames, T.detect_cuts(frames, alpha=1.0)), 2)
    return grams.select("item_id", "seg_no", "gram_no", "first_frame", F.size("frames").alias("frames"), F.round(total, 6).alias("total"))


@register("m4", """SELECT vec_id // 5 AS item_id, CAST(vec_id % 5 AS INT) AS frame_no, CAST(((pos_ - 1) // 8) // 2 AS INT) AS block_row, CAST(((pos_ - 1) % 8) // 2 AS INT) AS block_col, round(avg(x), 6) AS mean
FROM (SELECT vec_id, unnest(embedding)::DOUBLE AS x, generate_subscripts(embedding, 1) AS pos_ FROM embeddings) GROUP BY 1, 2, 3, 4""")
def m4(spark, d):
    return T.block_means(S.grid(spark, d)).withColumn("mean", F.round("mean", 6))


def grid_grams(spark, d):
    frames = T.coarse(S.grid(spark, d))
    return T.qgrams(T.select_keyframes(frames, T.detect_cuts(frames, alpha=1.0)))


register("m5")(lambda spark, d: T.merge_blocks(grid_grams(spark, d), tol=0.02))
register("m5_scanline")(lambda spark, d: T.merge_blocks(grid_grams(spark, d), tol=0.02, mode="scanline"))


@register("m6")
def m6(spark, d):
    grams = grid_grams(spark, d)
    return T.cuboids(grams, T.merge_blocks(grams, tol=0.02))


@register("m7")
def m7(spark, d):
    return T.normalize(T.cuboids(grid_grams(spark, d)))


register("m8", f"WITH {S.SQL_SHIPMENTS} SELECT item_id, sig_no, v, mu_num FROM cuboids")(lambda spark, d: S.shipments(spark, d))
_BIN = f"least(greatest(CAST(floor((a + 1.0::DOUBLE) / {2.0 / T.BINS}::DOUBLE) AS INT), 0), {T.BINS - 1})"
_HIST = f"hist_ AS (SELECT item_id, frame_no, list_transform(range({T.BINS}), lambda b: len(list_filter(x, lambda a: {_BIN} = b))) AS h FROM frames)"
_SHIFT = ", ".join(f"({f} - coalesce(lag({f}) OVER w, {f})) * 64" for f in ("(b // 8)", "(b % 8)", "(c // 8)", "(c % 8)"))
#: Descriptors in 64ths, the share of one block, which are whole numbers.
_DESCRIBED = {
    "ordinal": f"WITH {_CHANGE} SELECT item_id, frame_no AS seg_no, array_to_string(list_transform(x, lambda a: len(list_filter(x, lambda b: b < a)) * 64), ',') AS descriptor FROM frames",
    "colour": f"WITH {_CHANGE}, {_HIST} SELECT item_id, frame_no AS seg_no, array_to_string(list_transform(list_zip(h, coalesce(lag(h) OVER (PARTITION BY item_id ORDER BY frame_no), h)), lambda p: p[1] - p[2]), ',') AS descriptor FROM hist_",
    "cuts": f"WITH {segments_sql(3.0)} SELECT item_id, 0::INT AS seg_no, string_agg(CAST(n * 64 AS VARCHAR), ',' ORDER BY seg_no) AS descriptor FROM (SELECT item_id, seg_no, count(*) AS n FROM seg GROUP BY 1, 2) GROUP BY 1",
    "shift": f"WITH {_CHANGE}, ends_ AS (SELECT item_id, frame_no, list_position(x, list_max(x)) - 1 AS b, list_position(x, list_min(x)) - 1 AS c FROM frames) SELECT item_id, frame_no AS seg_no, concat_ws(',', {_SHIFT}) AS descriptor FROM ends_ WINDOW w AS (PARTITION BY item_id ORDER BY frame_no)",
    "histogram": f"WITH {_CHANGE}, {_HIST} SELECT item_id, frame_no AS seg_no, array_to_string(h, ',') AS descriptor FROM hist_",
}


def described(spark, d, kind):
    rows = T.describe(S.grid(spark, d), kind)
    return rows.select("item_id", "seg_no", F.concat_ws(",", F.transform("descriptor", lambda x: F.round(x * 64).cast("long").cast("string"))).alias("descriptor"))


for kind, name in (("ordinal", "m8a"), ("colour", "m8b"), ("cuts", "m8c"), ("shift", "m8d"), ("histogram", "m8e")):
    register(name, _DESCRIBED[kind])(lambda spark, d, k=kind: described(spark, d, k))


# M9-M14 ------------------------------------------------------------------------

_NEXT = "near AS (SELECT item_id AS left_id, sig_no AS left_sig, item_id AS right_id, lead(sig_no) OVER (PARTITION BY item_id ORDER BY sig_no) AS right_sig FROM (SELECT DISTINCT item_id, sig_no FROM cuboids))"


def consecutive(spark, d):
    sigs = S.shipments(spark, d)
    nxt = F.lead("sig_no").over(W.partitionBy("item_id").orderBy("sig_no"))
    keys = sigs.select("item_id", "sig_no").distinct().withColumn("right_sig", nxt).filter("right_sig is not null")
    return sigs, keys.select(F.col("item_id").alias("left_id"), F.col("sig_no").alias("left_sig"), F.col("item_id").alias("right_id"), "right_sig")


_M9_SQL = f"""WITH {SHIP}, {_NEXT} SELECT left_id, left_sig, right_id, right_sig, round(({_EMD})::DOUBLE / (l.mass * r.mass)::DOUBLE + 1e-9, 6) AS emd
FROM near JOIN wide l ON l.item_id = left_id AND l.sig_no = left_sig JOIN wide r ON r.item_id = right_id AND r.sig_no = right_sig"""


@register("m9", _M9_SQL)
def m9(spark, d):
    """All neighbouring years of all items, long form."""
    sigs, pairs = consecutive(spark, d)
    shares = sigs.select("item_id", "sig_no", "v", (F.col("mu_num") / F.sum("mu_num").over(W.partitionBy("item_id", "sig_no"))).alias("mu"))
    return E.emd_pairs(pairs, shares).withColumn("emd", F.round(F.col("emd") + 1e-9, 6))


def _side(rows, name):
    return rows.select(F.col("item_id").alias(f"{name}_id"), F.col("sig_no").alias(f"{name}_sig"), *[F.col(c).alias(f"{name[0]}_{c}") for c in [*(f"c{t}" for t in range(N_POINTS)), "mass", "moment"]])


def exact_pairs(spark, d):
    _, pairs = consecutive(spark, d)
    rows = wide(spark, d)
    return pairs.join(_side(rows, "left"), ["left_id", "left_sig"]).join(_side(rows, "right"), ["right_id", "right_sig"])


@register("m9b", _M9_SQL.replace("round(", "(").replace(" + 1e-9, 6)", ")"))
def m9b(spark, d):
    return exact_pairs(spark, d).select("left_id", "left_sig", "right_id", "right_sig", E.emd_exact(N_POINTS).alias("emd"))


@register("m9_arrays", _M9_SQL)
def m9_arrays(spark, d):
    _, pairs = consecutive(spark, d)
    listed = E.as_series(S.shipments(spark, d)).select("item_id", F.inline("series"))
    left = listed.select(F.col("item_id").alias("left_id"), F.col("sig_no").alias("left_sig"), F.col("cuboids").alias("l"))
    right = listed.select(F.col("item_id").alias("right_id"), F.col("sig_no").alias("right_sig"), F.col("cuboids").alias("r"))
    return pairs.join(left, ["left_id", "left_sig"]).join(right, ["right_id", "right_sig"]).select("left_id", "left_sig", "right_id", "right_sig", F.round(E.emd_arrays(F.col("l"), F.col("r")) + 1e-9, 6).alias("emd"))


@register("m10", _M9_SQL)
def m10(spark, d):
    """The general transport kernel; with the plain cost it equals the area."""
    @F.pandas_udf("double")
    def move(left: pd.Series, right: pd.Series) -> pd.Series:
        return pd.Series([E.transport([(c["v"], c["mu"]) for c in a], [(c["v"], c["mu"]) for c in b]) for a, b in zip(left, right, strict=True)])

    _, pairs = consecutive(spark, d)
    listed = E.as_series(S.shipments(spark, d)).select("item_id", F.inline("series"))
    left = listed.select(F.col("item_id").alias("left_id"), F.col("sig_no").alias("left_sig"), F.col("cuboids").alias("l"))
    right = listed.select(F.col("item_id").alias("right_id"), F.col("sig_no").alias("right_sig"), F.col("cuboids").alias("r"))
    return pairs.join(left, ["left_id", "left_sig"]).join(right, ["right_id", "right_sig"]).select("left_id", "left_sig", "right_id", "right_sig", F.round(move("l", "r") + 1e-9, 6).alias("emd"))


@register("m11", _M9_SQL.replace("round((", "round(1 / (1 + (").replace(" + 1e-9, 6) AS emd", ") + 1e-9, 6) AS simc"))
def m11(spark, d):
    return exact_pairs(spark, d).select("left_id", "left_sig", "right_id", "right_sig", F.round(E.similarity(E.emd_exact(N_POINTS)) + 1e-9, 6).alias("simc"))


for mode in ("all", "best", "mutual"):
    register(f"m12_{mode}", f"{HEAD}, {content_sql(mode)} SELECT query_id, item_id, round(content, 6) AS content, matches FROM content")(lambda spark, d, m=mode: content(spark, d, m).withColumn("content", F.round("content", 6)))
for mode in ("greedy", "optimal"):
    register(f"m12_{mode}")(lambda spark, d, m=mode: content(spark, d, m))


@register("m13", f"{HEAD} SELECT query_id, count(*) AS pairs, count(*) FILTER (WHERE 1 / (1 + apart) >= 0.5) AS after_bound, count(*) FILTER (WHERE simc >= 0.5) AS kept, count(*) FILTER (WHERE simc > 1 / (1 + apart) + 1e-9) AS broken FROM pairs GROUP BY 1")
def m13(spark, d):
    """How many distances the bound saves at a similarity of 0.5, and that it holds."""
    rows = wide(spark, d)
    value = [f"c{t}" for t in range(N_POINTS)] + ["mass", "moment"]
    left = S.source_items(spark, d).join(rows, "item_id").select("query_id", F.col("item_id").alias("asked"), *[F.col(c).alias(f"l_{c}") for c in value])
    right = rows.select("item_id", *[F.col(c).alias(f"r_{c}") for c in value])
    pairs = right.join(F.broadcast(left), F.col("item_id") != F.col("asked")).select("query_id", E.similarity(E.emd_exact(N_POINTS)).alias("s"), E.similarity_bound().alias("b"))
    return pairs.groupBy("query_id").agg(F.count(F.lit(1)).alias("pairs"), F.count_if(F.col("b") >= 0.5).alias("after_bound"), F.count_if(F.col("s") >= 0.5).alias("kept"), F.count_if(F.col("s") > F.col("b") + 1e-9).alias("broken"))


CONTENT_RUN = f"{HEAD}, {content_sql()} {ranked_sql('content', 'content', 'content_only')}"


@register("m14", CONTENT_RUN)
@register("b1", CONTENT_RUN)
def b1(spark, d):
    return P.as_run(content(spark, d), "content", "content_only", TOP)


# M15-M21 -----------------------------------------------------------------------

_A, _B = Z.coefficients(Z.TREES, Z.HASHES, N_POINTS, WIDTH)
_VEC = "vecs AS (SELECT item_id, sig_no, " + ", ".join(f"coalesce(sum(mu_num) FILTER (WHERE v <= {LOW + t}), 0)::DOUBLE / sum(mu_num)::DOUBLE * 1.0 AS p{t}" for t in range(N_POINTS)) + " FROM cuboids GROUP BY 1, 2)"


def embedded(spark, d):
    return Z.embed(S.shipments(spark, d), LOW, HIGH, N_POINTS)


def index(spark, d):
    return Z.build(embedded(spark, d), WIDTH, dims=N_POINTS)


def _hash_sql(tree: int, h: int) -> str:
    total = f"({float(_B[tree, h])!r}::DOUBLE)"
    for t in range(N_POINTS):
        total = f"({total} + ({float(_A[tree, h, t])!r}::DOUBLE) * p{t})"
    return f"CAST(floor({total} / {WIDTH}::DOUBLE) AS BIGINT)"


def _z_sql() -> str:
    half, top = 1 << (Z.BITS - 1), (1 << Z.BITS) - 1
    hashed = " UNION ALL ".join(f"SELECT {t} AS tree, item_id, sig_no, " + ", ".join(f"least(greatest({_hash_sql(t, h)} + {half}, 0), {top}) AS h{h}" for h in range(Z.HASHES)) + " FROM vecs" for t in range(Z.TREES))
    bits = " | ".join(f"(((h{h} >> {bit}) & 1) << {bit * Z.HASHES + Z.HASHES - 1 - h})" for bit in range(Z.BITS) for h in range(Z.HASHES))
    return f"hashes AS ({hashed}), zindex AS (SELECT tree, {bits} AS z, item_id, sig_no FROM hashes)"


Z_HEAD = f"WITH {S.SQL_SHIPMENTS}, {_VEC}, {_z_sql()}"
TOTAL_BITS = Z.BITS * Z.HASHES


@register("m15", f"WITH {S.SQL_SHIPMENTS}, {_VEC} SELECT item_id, sig_no, " + " || ',' || ".join(f"CAST(CAST(round(p{t} * 10000) AS BIGINT) AS VARCHAR)" for t in range(N_POINTS)) + " AS vec FROM vecs")
def m15(spark, d):
    return embedded(spark, d).select("item_id", "sig_no", F.concat_ws(",", F.transform("vec", lambda x: F.round(x * 10000).cast("long").cast("string"))).alias("vec"))


@register("m16", f"WITH {S.SQL_SHIPMENTS}, {_VEC} SELECT item_id, sig_no, " + ", ".join(f"{_hash_sql(0, h)} AS h{h}" for h in range(Z.HASHES)) + " FROM vecs")
def m16(spark, d):
    columns = Z.l1_hash(F.col("vec"), _A[0], _B[0], WIDTH)
    return embedded(spark, d).select("item_id", "sig_no", *[c.alias(f"h{i}") for i, c in enumerate(columns)])


register("m17", f"{Z_HEAD} SELECT tree, z, item_id, sig_no FROM zindex WHERE tree = 0")(lambda spark, d: index(spark, d).filter("tree = 0"))
register("m18", f"{Z_HEAD} SELECT tree, z, item_id, sig_no FROM zindex")(index)


@register("m19", "SELECT * FROM (VALUES (5::BIGINT, 4::BIGINT, 11), (5::BIGINT, 2055::BIGINT, 0), (5::BIGINT, 5::BIGINT, 12)) AS t(a, b, prefix_len)")
def m19(spark, d):
    rows = spark.createDataFrame([(5, 4), (5, 2055), (5, 5)], "a long, b long")
    return rows.withColumn("prefix_len", Z.common_prefix(F.col("a"), F.col("b"), 12))


_PREFIX = f"""met AS MATERIALIZED (
  SELECT query_id, s.item_id AS asked, e.item_id, q.sig_no AS left_sig, e.tree, max(CASE WHEN e.z = q.z THEN {TOTAL_BITS} ELSE {TOTAL_BITS} - length(bin(xor(e.z, q.z))) END) AS p
  FROM sources s JOIN zindex q ON q.item_id = s.item_id JOIN zindex e ON e.tree = q.tree AND e.item_id <> s.item_id GROUP BY ALL),
best AS (SELECT query_id, item_id, max(p) AS p FROM met GROUP BY 1, 2),
rounds AS (SELECT bits, min(n) AS least FROM (SELECT bits, query_id, count(*) FILTER (WHERE p >= bits) AS n FROM best, (SELECT unnest(generate_series({TOTAL_BITS % Z.STEP}, {TOTAL_BITS}, {Z.STEP})) AS bits) GROUP BY 1, 2) GROUP BY 1),
stop_ AS (SELECT coalesce(max(bits) FILTER (WHERE least >= {Z.WANTED}), min(bits)) AS bits FROM rounds),
sig_counts AS (SELECT item_id, count(*) AS n FROM zindex WHERE tree = 0 GROUP BY 1),
candidates AS (
  SELECT query_id, b.item_id, prefix_len, CAST(row_number() OVER (PARTITION BY query_id ORDER BY shared::DOUBLE / (x.n + y.n)::DOUBLE DESC, b.item_id) AS INT) AS rank
  FROM (SELECT query_id, asked, item_id, CAST(max(p) AS INT) AS prefix_len, sum(p) AS shared FROM met, stop_ WHERE p >= bits GROUP BY 1, 2, 3) b
  JOIN sig_counts x ON x.item_id = b.item_id JOIN sig_counts y ON y.item_id = asked)"""


@register("m20", f"{Z_HEAD}, {S.SQL_SOURCES}, {_PREFIX} SELECT query_id, item_id, prefix_len, rank FROM candidates")
@register("m51", f"{Z_HEAD}, {S.SQL_SOURCES}, {_PREFIX} SELECT query_id, item_id, prefix_len, rank FROM candidates")
def m20(spark, d):
    return Z.prefix_candidates(S.source_items(spark, d), Scratch(spark, "zindex").keep(index(spark, d)), TOTAL_BITS)


@register("m20_neighbours")
def m20_neighbours(spark, d):
    return Z.neighbours(Scratch(spark, "zindex").keep(index(spark, d)), S.source_items(spark, d), TOTAL_BITS)


_TOP_CONTENT = f"{PAIRS}, {content_sql()}, top_ AS (SELECT query_id, item_id FROM ({ranked_sql('content', 'content', 'content_only')}))"


@register(
    "m21",
    f"""{Z_HEAD}, {S.SQL_SOURCES}, {_PREFIX}, wide AS (SELECT item_id, sig_no, sum(mu_num) AS mass, sum(v * mu_num) AS moment, {_C} FROM cuboids GROUP BY 1, 2),
counts AS (SELECT item_id, count(*) AS n FROM wide GROUP BY 1), {_TOP_CONTENT}, seen AS (SELECT query_id, count(*) AS candidates FROM candidates GROUP BY 1)
SELECT t.query_id, count(*) AS wanted, count(c.item_id) AS found, any_value(s.candidates) AS candidates, (SELECT count(*) FROM sig_counts) - 1 AS items
FROM top_ t LEFT JOIN candidates c USING (query_id, item_id) JOIN seen s USING (query_id) GROUP BY 1""",
)
def m21(spark, d):
    """Recall of the index: how many of the ten best items by content are among its
    candidates, and how many candidates of how many items there are."""
    scratch = Scratch(spark, "m21")
    found = scratch.keep(m20(spark, d))
    seen = found.groupBy("query_id").agg(F.count(F.lit(1)).alias("candidates"))
    items = wide(spark, d).select("item_id").distinct().agg((F.count(F.lit(1)) - 1).alias("items"))
    return Z.recall(found, b1(spark, d)).join(seen, "query_id").crossJoin(F.broadcast(items)).select("query_id", "wanted", "found", "candidates", "items")  # one row


# M48-M54, B2-B6 ------------------------------------------------------------------

FUSED = """fused AS (SELECT coalesce(c.query_id, j.query_id) AS query_id, coalesce(c.item_id, j.item_id) AS item_id, coalesce(content, 0) AS c, coalesce(jaccard, 0) AS a
  FROM content c FULL JOIN jac j ON c.query_id = j.query_id AND c.item_id = j.item_id)"""
FULL = f"WITH {PURCHASE}, {SHIP}, {S.SQL_SOURCES}, {PAIRS}, {content_sql()}, {JACCARD}, {FUSED}"
_RULES = {"weighted": "(1 - 0.7::DOUBLE) * c + 0.7::DOUBLE * a", "average": "(c + a) / 2", "max": "greatest(c, a)"}


def exact_audience(spark, d):
    return A.jaccard(S.source_items(spark, d), items_of(spark, d, "purchase")).withColumnRenamed("jaccard", "audience")


for rule, name in (("weighted", "m48"), ("average", "m48b"), ("max", "m48c")):
    register(name, f"{FULL} SELECT query_id, item_id, round({_RULES[rule]}, 6) AS fused FROM fused")(lambda spark, d, r=rule: P.fuse(content(spark, d), exact_audience(spark, d), rule=r).select("query_id", "item_id", F.round("fused", 6).alias("fused")))


@register("m49", f"{BASE} SELECT community, item_id, cnt FROM hist")
def m49(spark, d):
    return H.postings(H.histograms(*cohort_members(spark, d)))


from tandem.plans.catalog_audience import APPROX  # noqa: E402


@register("m50", f"{BASE}, {S.SQL_SOURCES}, {APPROX} SELECT query_id, item_id, round(approx, 6) AS approx, CAST(row_number() OVER (PARTITION BY query_id ORDER BY approx DESC, item_id) AS INT) AS rank FROM approx")
def m50(spark, d):
    rows = P.audience_candidates(S.source_items(spark, d), Scratch(spark, "postings").keep(H.postings(H.histograms(*cohort_members(spark, d)))))
    return rows.select("query_id", "item_id", F.round("approx", 6).alias("approx"), "rank")


COHORT_FULL = f"WITH {COHORT}, {SHIP}, {S.SQL_SOURCES}, {PAIRS}, {content_sql()}, {JACCARD}, {FUSED}"


def searched(spark, d, stop):
    """Contents are scored for the candidates of a round only; items that the index
    has not met come in the order of their histogram score."""
    items, members = cohort_members(spark, d, 60)
    scratch = Scratch(spark, "m52")
    queries, rows = scratch.keep(S.source_items(spark, d)), scratch.keep(wide(spark, d))
    numbers = scratch.keep(counts(rows))
    score = lambda pairs: E.series(E.pair_signatures(pairs, queries, rows, N_POINTS), numbers)
    candidates = scratch.keep(m20(spark, d))
    upper = scratch.keep(E.series_bound(queries, rows))
    postings = scratch.keep(H.histograms(items, members))
    return P.search(queries, score, candidates, items, postings, TOP, stop=stop, content_bound=upper)


@register("m52", f"{COHORT_FULL} {ranked_sql('fused', _RULES['weighted'], 'search')}".replace("SELECT query_id, item_id, round(", "SELECT query_id, item_id, round("))
def m52(spark, d):
    return searched(spark, d, "bound")[0]


@register("m52_work")
def m52_work(spark, d):
    """Pairs that the search scores, of those that the exhaustive form scores."""
    _, stats = searched(spark, d, "bound")
    every = wide(spark, d).select("item_id").distinct().count() - 1
    return spark.createDataFrame([(stats["rounds"], stats["scored"], every * 10)], "rounds int, scored long, exhaustive long")


register("m52_rounds")(lambda spark, d: searched(spark, d, "rounds")[0])
FUSED_RUN = f"{FULL} {ranked_sql('fused', _RULES['weighted'], 'fused')}"


@register("m53", FUSED_RUN)
@register("b3", FUSED_RUN)
def m53(spark, d):
    return P.exhaustive(S.source_items(spark, d), content(spark, d), items_of(spark, d, "purchase"), TOP)


@register("b2", f"WITH {PURCHASE}, {S.SQL_SOURCES}, {JACCARD} {ranked_sql('jac', 'jaccard', 'audience_only')}")
def b2(spark, d):
    return P.as_run(exact_audience(spark, d), "audience", "audience_only", TOP)


def _histogram_run(spark, d, scheme, hashed):
    """Audiences looked up by scanning member lists, or by the chained table."""
    items, members = cohort_members(spark, d)
    queries = S.source_items(spark, d)
    users = items.select("user").distinct()
    found = N.lookup(users, N.chains(members, SIZE), SIZE) if hashed else N.lookup_scan(users, members)
    sparse = H.histograms(items, found.select("user", "community"))
    approx = H.similarity(queries, sparse).withColumnRenamed("approx", "audience")
    return P.as_run(P.fuse(content(spark, d), approx), "fused", scheme, TOP)


def _histogram_sql(scheme):
    joined = "joined AS (SELECT coalesce(c.query_id, j.query_id) AS query_id, coalesce(c.item_id, j.item_id) AS item_id, coalesce(content, 0) AS c, coalesce(approx, 0) AS a FROM content c FULL JOIN approx j ON c.query_id = j.query_id AND c.item_id = j.item_id)"
    return f"{BASE}, {SHIP}, {S.SQL_SOURCES}, {PAIRS}, {content_sql()}, {APPROX}, {joined} {ranked_sql('joined', _RULES['weighted'], scheme)}"


register("b3a", _histogram_sql("fused_histogram"))(lambda spark, d: _histogram_run(spark, d, "fused_histogram", False))
register("b3b", _histogram_sql("fused_histogram_hashed"))(lambda spark, d: _histogram_run(spark, d, "fused_histogram_hashed", True))


def modalities(spark, d):
    """Words, levels of words (for images), lengths of words (for sound)."""
    queries = S.source_items(spark, d)
    docs = S.table(spark, d, "documents").filter("doc_id is not null")
    words = S.doc_words(spark, d)
    visual = P.shares(words.select("item_id", F.floor(F.col("level") / 16).alias("bin")))
    lengths = docs.select(F.col("doc_id").alias("item_id"), F.explode(F.split("text", " ")).alias("w"))
    rhythm = P.shares(lengths.select("item_id", F.least(F.length("w"), F.lit(15)).alias("bin")))
    return queries, [P.text_scores(queries, docs.select("doc_id", "text")), P.overlap_scores(queries, visual), P.overlap_scores(queries, rhythm)]


@register("b4")
def b4(spark, d):
    queries, parts = modalities(spark, d)
    clicks = Scratch(spark, "clicks").keep(P.as_run(parts[0], "s", "text", 3).select("query_id", "item_id"))
    return P.multimodal(parts, clicks, TOP)


def by_alignment(spark, d, measure):
    queries = Scratch(spark, measure).keep(S.source_items(spark, d))
    found = L.scores(queries, L.flat_series(S.shipments(spark, d)), (measure,), asked=L.flat_series(S.shipments(spark, d, queries)))
    return P.as_run(found, measure, measure, TOP)


register("b5")(lambda spark, d: by_alignment(spark, d, "dtw"))
register("b6")(lambda spark, d: by_alignment(spark, d, "erp"))
del HASH
