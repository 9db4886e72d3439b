"""Queries of O01-O59: the relational operators that the methods rest on. Most run
one SQL text in both engines; the rest use the DataFrame interface."""

from __future__ import annotations

from pyspark.sql import Window as W
from pyspark.sql import functions as F

from tandem.functions.python import register_python
from tandem.registry import register
from tandem.sources import carriers as S
from tandem.sources.generated import EDITS, generated_frames
from tandem.sources.scratch import Scratch

TABLES = ("region", "nation", "customer", "supplier", "part", "orders", "lineitem", "events", "documents", "embeddings", "pages", "benchmark", "labels", "conversations")


def views(spark, d):
    for t in TABLES:
        S.table(spark, d, t).createOrReplaceTempView(t)
    return spark


def both(name: str, sql: str, oracle: str | None = None):
    register(name, oracle or sql)(lambda spark, d: views(spark, d).sql(sql))


@register("o01", " UNION ALL ".join(f"SELECT '{t}' AS name, count(*) AS n FROM {t}" for t in TABLES))
def o01(spark, d):
    parts = [S.table(spark, d, t).agg(F.count(F.lit(1)).alias("n")).select(F.lit(t).alias("name"), "n") for t in TABLES]
    out = parts[0]
    for p in parts[1:]:
        out = out.unionByName(p)
    return out


@register("o02", "SELECT l_orderkey, l_partkey FROM lineitem WHERE l_shipdate >= TIMESTAMP '2000-01-01' AND l_quantity > 45")
def o02(spark, d):
    return S.table(spark, d, "lineitem").filter((F.col("l_shipdate") >= F.lit("2000-01-01").cast("timestamp")) & (F.col("l_quantity") > 45)).select("l_orderkey", "l_partkey")


@register("o03", "SELECT p_brand, count(*) AS n FROM part WHERE p_brand = 'Brand#3' GROUP BY 1")
def o03(spark, d):
    """A partitioned sink: the reader of one brand reads one folder."""
    scratch = Scratch(spark, "o03")
    path = f"{scratch.root}/parts"
    S.table(spark, d, "part").select("p_partkey", "p_brand").repartition("p_brand").write.partitionBy("p_brand").parquet(path)
    return spark.read.parquet(path).filter("p_brand = 'Brand#3'").groupBy("p_brand").agg(F.count(F.lit(1)).alias("n"))


@register("o04", "SELECT c_custkey, c_name, c_nationkey FROM customer")
def o04(spark, d):
    """Through CSV, JSON lines and ORC and back."""
    df = S.table(spark, d, "customer").select("c_custkey", "c_name", "c_nationkey")
    root = Scratch(spark, "o04").root
    for kind in ("csv", "json", "orc"):
        df.write.format(kind).save(f"{root}/{kind}")
        df = spark.read.format(kind).schema(df.schema).load(f"{root}/{kind}")
    return df


@register("o06", "SELECT count(*) AS n FROM nation")
def o06(spark, d):
    from tandem.sources.state import VersionedTable

    state = VersionedTable(spark, Scratch(spark, "o06").root)
    state.write(S.table(spark, d, "region").select(F.col("r_regionkey").alias("k")))
    state.write(S.table(spark, d, "nation").select(F.col("n_nationkey").alias("k")))
    return state.read().agg(F.count(F.lit(1)).alias("n"))


both("o10", "SELECT o_orderkey, CASE WHEN o_totalprice > 200000 THEN 'high' WHEN o_totalprice > 100000 THEN 'mid' ELSE 'low' END AS class, CAST(floor(o_totalprice) AS BIGINT) AS whole FROM orders")
both("o11", "SELECT p_partkey FROM part WHERE p_size BETWEEN 5 AND 20 AND p_brand IN ('Brand#1', 'Brand#2') AND p_type LIKE '%S%' AND p_name IS NOT DISTINCT FROM p_name", None)
both("o12", "SELECT vec_id FROM embeddings WHERE exists(embedding, x -> x > 0.35) AND forall(embedding, x -> x > -0.5)", "SELECT vec_id FROM embeddings WHERE len(list_filter(embedding, lambda x: x > 0.35::DECIMAL(3,2)::FLOAT)) > 0 AND len(list_filter(embedding, lambda x: x <= -0.5)) = 0")
both("o13", "SELECT c_custkey FROM customer WHERE c_custkey % 10 = 3")
both("o14", "SELECT p_partkey FROM part p WHERE p_retailprice > (SELECT avg(p_retailprice) FROM part q WHERE q.p_brand = p.p_brand)")
both("o20", "SELECT o_orderpriority, count(*) AS n FROM lineitem JOIN orders ON l_orderkey = o_orderkey JOIN customer ON o_custkey = c_custkey GROUP BY o_orderpriority")


@register("o20_merge", "SELECT o_orderpriority, count(*) AS n FROM lineitem JOIN orders ON l_orderkey = o_orderkey GROUP BY 1")
def o20_merge(spark, d):
    return S.table(spark, d, "lineitem").join(S.table(spark, d, "orders").hint("merge"), F.col("l_orderkey") == F.col("o_orderkey")).groupBy("o_orderpriority").agg(F.count(F.lit(1)).alias("n"))


@register("o21", "SELECT n_name, count(*) AS n FROM customer JOIN nation ON c_nationkey = n_nationkey GROUP BY 1")
def o21(spark, d):
    return S.table(spark, d, "customer").join(F.broadcast(S.table(spark, d, "nation")), F.col("c_nationkey") == F.col("n_nationkey")).groupBy("n_name").agg(F.count(F.lit(1)).alias("n"))


both("o22", "SELECT r_name, n_name FROM region CROSS JOIN nation WHERE r_regionkey <> n_regionkey")
both("o23", "SELECT a.c_custkey AS a, b.c_custkey AS b FROM customer a JOIN customer b ON a.c_nationkey = b.c_nationkey AND a.c_mktsegment = b.c_mktsegment AND a.c_custkey < b.c_custkey AND a.c_acctbal > b.c_acctbal + 5000")
both("o24", "SELECT coalesce(c_custkey, -1) AS c_custkey, coalesce(o_orderkey, -1) AS o_orderkey FROM customer FULL JOIN (SELECT * FROM orders WHERE o_totalprice > 300000) o ON c_custkey = o_custkey")
both("o25", "SELECT c_custkey FROM customer WHERE NOT EXISTS (SELECT 1 FROM orders WHERE o_custkey = c_custkey AND o_totalprice > 100000) AND c_custkey IN (SELECT o_custkey FROM orders)")


@register("o26", "SELECT s_suppkey, count(*) AS n FROM supplier JOIN customer ON c_acctbal BETWEEN s_acctbal AND s_acctbal + 100 GROUP BY 1")
def o26(spark, d):
    """Band join by bins: a row meets only the two bins that its band touches."""
    s = S.table(spark, d, "supplier").select("s_suppkey", "s_acctbal").withColumn("bin", F.explode(F.sequence(F.floor(F.col("s_acctbal") / 100), F.floor((F.col("s_acctbal") + 100) / 100))))
    c = S.table(spark, d, "customer").select("c_acctbal", F.floor(F.col("c_acctbal") / 100).alias("bin"))
    return s.join(c, "bin").filter(F.col("c_acctbal").between(F.col("s_acctbal"), F.col("s_acctbal") + 100)).groupBy("s_suppkey").agg(F.count(F.lit(1)).alias("n"))


@register("o27", "SELECT e.event_id, p.event_id AS last_purchase FROM events e ASOF LEFT JOIN (SELECT user_id, ts, max(event_id) AS event_id FROM events WHERE event_type = 'purchase' GROUP BY 1, 2) p ON e.user_id = p.user_id AND e.ts > p.ts")
def o27(spark, d):
    """As-of join: the last purchase of the same user before an event."""
    e = S.table(spark, d, "events").select("event_id", "user_id", "ts", F.when(F.col("event_type") == "purchase", F.col("event_id")).alias("bought"))
    # rows of one time must not see each other: a range frame that ends before
    order = W.partitionBy("user_id").orderBy(F.unix_micros(F.col("ts").cast("timestamp"))).rangeBetween(W.unboundedPreceding, -1)
    best = F.max(F.when(F.col("bought").isNotNull(), F.struct("ts", "bought"))).over(order)
    return e.withColumn("b", best).select("event_id", F.col("b.bought").alias("last_purchase"))


both("o28", "SELECT o_orderkey, m FROM orders JOIN (SELECT explode(sequence(0, 11)) AS m) ON o_orderdate >= add_months(DATE '1996-01-01', m) AND o_orderdate < add_months(DATE '1996-01-01', m + 1)", "SELECT o_orderkey, CAST(m AS INT) AS m FROM orders JOIN (SELECT unnest(range(0, 12)) AS m) ON o_orderdate >= DATE '1996-01-01' + to_months(CAST(m AS INT)) AND o_orderdate < DATE '1996-01-01' + to_months(CAST(m AS INT) + 1)")
both("o29", "SELECT n_nationkey, t.c_custkey FROM nation, LATERAL (SELECT c_custkey FROM customer WHERE c_nationkey = n_nationkey ORDER BY c_acctbal DESC, c_custkey LIMIT 3) t")
both("o30", "SELECT l_returnflag, l_linestatus, count(*) AS n, CAST(sum(l_quantity) AS BIGINT) AS quantity FROM lineitem GROUP BY l_returnflag, l_linestatus")
both("o31", "SELECT l_returnflag, count(DISTINCT l_partkey) AS parts, count(DISTINCT l_suppkey) AS suppliers FROM lineitem GROUP BY l_returnflag")


@register("o32")
def o32(spark, d):
    return S.table(spark, d, "lineitem").agg(F.approx_count_distinct("l_partkey").alias("parts"), F.percentile_approx("l_quantity", 0.5).alias("median"))


both("o33", "SELECT l_returnflag, l_linestatus, count(*) AS n FROM lineitem GROUP BY GROUPING SETS ((l_returnflag, l_linestatus), (l_returnflag), ())")
both("o33_cube", "SELECT coalesce(c_mktsegment, 'all') AS c_mktsegment, coalesce(c_nationkey, -1) AS c_nationkey, count(*) AS n FROM customer GROUP BY CUBE (c_mktsegment, c_nationkey)")
both("o33_rollup", "SELECT coalesce(c_mktsegment, 'all') AS c_mktsegment, coalesce(c_nationkey, -1) AS c_nationkey, count(*) AS n FROM customer GROUP BY ROLLUP (c_mktsegment, c_nationkey)")


@register("o34", "SELECT c_nationkey, count(*) FILTER (WHERE c_mktsegment = 'BUILDING') AS building, count(*) FILTER (WHERE c_mktsegment = 'MACHINERY') AS machinery FROM customer GROUP BY 1")
def o34(spark, d):
    p = S.table(spark, d, "customer").groupBy("c_nationkey").pivot("c_mktsegment", ["BUILDING", "MACHINERY"]).agg(F.count(F.lit(1)))
    return p.select("c_nationkey", F.coalesce("BUILDING", F.lit(0)).alias("building"), F.coalesce("MACHINERY", F.lit(0)).alias("machinery"))


@register("o34_unpivot", "SELECT p_partkey, 'size' AS what, p_size::DOUBLE AS value FROM part UNION ALL SELECT p_partkey, 'price', p_retailprice FROM part")
def o34_unpivot(spark, d):
    p = S.table(spark, d, "part").select("p_partkey", F.col("p_size").cast("double").alias("size"), F.col("p_retailprice").alias("price"))
    return p.unpivot("p_partkey", ["size", "price"], "what", "value")


both("o35", "SELECT n_regionkey, array_join(array_sort(collect_set(n_name)), ',') AS nations FROM nation GROUP BY n_regionkey", "SELECT n_regionkey, string_agg(n_name, ',' ORDER BY n_name) AS nations FROM nation GROUP BY 1")
both("o36", "SELECT c_nationkey, max_by(c_name, struct(c_acctbal, c_custkey)) AS richest FROM customer GROUP BY c_nationkey", "SELECT c_nationkey, arg_max(c_name, (c_acctbal, c_custkey)) AS richest FROM customer GROUP BY 1")
both("o37", "SELECT c_nationkey, round(stddev_pop(c_acctbal), 4) AS sd, round(var_pop(c_acctbal), 2) AS va, round(median(c_acctbal), 4) AS med FROM customer GROUP BY c_nationkey")
both("o38", "SELECT c_nationkey, count(*) FILTER (WHERE c_acctbal > 0) AS positive, count_if(c_acctbal < 0) AS negative FROM customer GROUP BY c_nationkey", "SELECT c_nationkey, count(*) FILTER (WHERE c_acctbal > 0) AS positive, count(*) FILTER (WHERE c_acctbal < 0) AS negative FROM customer GROUP BY 1")
both("o40", "SELECT c_custkey, CAST(row_number() OVER w AS BIGINT) AS a, CAST(rank() OVER (PARTITION BY c_nationkey ORDER BY c_mktsegment) AS BIGINT) AS b, CAST(dense_rank() OVER (PARTITION BY c_nationkey ORDER BY c_mktsegment) AS BIGINT) AS c, CAST(ntile(4) OVER w AS BIGINT) AS q FROM customer WINDOW w AS (PARTITION BY c_nationkey ORDER BY c_acctbal, c_custkey)")
both("o41", "SELECT o_orderkey, lag(o_totalprice) OVER w AS before, lead(o_totalprice) OVER w AS after, first_value(o_orderkey) OVER w AS first FROM orders WINDOW w AS (PARTITION BY o_custkey ORDER BY o_orderdate, o_orderkey)")
both("o42", "SELECT l_orderkey, l_linenumber, l_partkey, CAST(sum(l_quantity) OVER (PARTITION BY l_orderkey ORDER BY l_linenumber, l_partkey, l_suppkey, l_shipdate, l_quantity ROWS BETWEEN UNBOUNDED PRECEDING AND CURRENT ROW) AS BIGINT) AS so_far, CAST(sum(l_quantity) OVER (PARTITION BY l_orderkey ORDER BY l_linenumber, l_partkey, l_suppkey, l_shipdate, l_quantity ROWS BETWEEN 1 PRECEDING AND 1 FOLLOWING) AS BIGINT) AS around FROM lineitem")


@register("o43", "SELECT event_id, count(*) OVER (PARTITION BY user_id ORDER BY ts RANGE BETWEEN INTERVAL 1 DAY PRECEDING AND CURRENT ROW) AS recent FROM events")
def o43(spark, d):
    order = W.partitionBy("user_id").orderBy(F.unix_micros(F.col("ts").cast("timestamp"))).rangeBetween(-86_400_000_000, 0)
    return S.table(spark, d, "events").select("event_id", F.count(F.lit(1)).over(order).alias("recent"))


both("o44", "SELECT p_partkey, p_retailprice FROM part ORDER BY p_retailprice DESC, p_partkey")
both("o45", "SELECT o_orderkey, o_totalprice FROM orders ORDER BY o_totalprice DESC, o_orderkey LIMIT 20 OFFSET 5")
both("o45_grouped", "SELECT c_nationkey, c_custkey FROM (SELECT c_nationkey, c_custkey, row_number() OVER (PARTITION BY c_nationkey ORDER BY c_acctbal DESC, c_custkey) AS r FROM customer) t WHERE r <= 5")
both("o46", "(SELECT l_partkey FROM lineitem WHERE l_quantity > 48 INTERSECT SELECT l_partkey FROM lineitem WHERE l_discount > 0.09) EXCEPT SELECT l_partkey FROM lineitem WHERE l_returnflag = 'R' AND l_quantity > 49")
both("o46_all", "SELECT c_nationkey FROM customer WHERE c_acctbal > 0 EXCEPT ALL SELECT s_nationkey FROM supplier")
both("o47", "SELECT DISTINCT c_mktsegment, c_nationkey FROM customer")
both("o48", "WITH RECURSIVE t(n, total) AS (SELECT 1, 1 UNION ALL SELECT n + 1, total + n + 1 FROM t WHERE n < 30) SELECT n, total FROM t")
both("o50", "SELECT c_custkey, lower(c_name) AS l, substring(c_name, 1, 4) AS s, levenshtein(c_name, c_mktsegment) AS d, length(c_name) AS n, ascii(c_name) AS a, regexp_replace(c_name, '[0-9]', '') AS r FROM customer", "SELECT c_custkey, lower(c_name) AS l, substring(c_name, 1, 4) AS s, CAST(levenshtein(c_name, c_mktsegment) AS INT) AS d, CAST(length(c_name) AS INT) AS n, ascii(c_name) AS a, regexp_replace(c_name, '[0-9]', '', 'g') AS r FROM customer")
both("o51", "SELECT c_custkey, shiftleft(c_custkey, 3) AS l, shiftright(c_custkey, 1) AS r, c_custkey ^ 21 AS x, bin(c_custkey) AS b FROM customer", "SELECT c_custkey, c_custkey << 3 AS l, c_custkey >> 1 AS r, xor(c_custkey, 21) AS x, bin(c_custkey) AS b FROM customer")
both("o52", "SELECT l_orderkey, l_linenumber, CAST(floor(l_extendedprice) AS BIGINT) AS f, greatest(l_quantity, 10.0) AS g, least(l_discount, l_tax) AS s, round(exp(l_discount), 6) AS e, pmod(l_orderkey, 7) AS p FROM lineitem", "SELECT l_orderkey, l_linenumber, CAST(floor(l_extendedprice) AS BIGINT) AS f, greatest(l_quantity, 10.0::DOUBLE) AS g, least(l_discount, l_tax) AS s, round(exp(l_discount), 6) AS e, l_orderkey % 7 AS p FROM lineitem")
both("o53", "SELECT o_orderkey, year(o_orderdate) AS y, CAST(CAST(date_trunc('month', o_orderdate) AS DATE) AS VARCHAR(10)) AS m, datediff(o_orderdate, DATE '1995-01-01') AS d FROM orders", "SELECT o_orderkey, CAST(year(o_orderdate) AS INT) AS y, CAST(CAST(date_trunc('month', o_orderdate) AS DATE) AS VARCHAR(10)) AS m, CAST(datediff('day', DATE '1995-01-01', CAST(o_orderdate AS DATE)) AS INT) AS d FROM orders")
both("o54", "SELECT vec_id, size(filter(embedding, x -> x > 0)) AS pos, round(aggregate(transform(embedding, x -> CAST(x AS DOUBLE) * x), CAST(0 AS DOUBLE), (a, b) -> a + b), 4) AS norm FROM embeddings", "SELECT vec_id, CAST(len(list_filter(embedding, lambda x: x > 0)) AS INT) AS pos, round(list_sum(list_transform(embedding, lambda x: x::DOUBLE * x::DOUBLE)), 4) AS norm FROM embeddings")
both("o55", "SELECT n_regionkey, map_from_entries(array_agg(struct(n_nationkey, n_name)))[min(n_nationkey)] AS first FROM nation GROUP BY n_regionkey", "SELECT n_regionkey, arg_min(n_name, n_nationkey) AS first FROM nation GROUP BY 1")
both("o56", "SELECT event_id, CAST(get_json_object(props, '$.k') AS INT) AS k, from_json(props, 'k INT').k AS j FROM events", "SELECT event_id, CAST(json_extract_string(props, '$.k') AS INT) AS k, CAST(json_extract_string(props, '$.k') AS INT) AS j FROM events")
both("o57", "SELECT p_partkey, s.brand AS brand, s.size AS size FROM (SELECT p_partkey, named_struct('brand', p_brand, 'size', p_size) AS s FROM part) t", "SELECT p_partkey, p_brand AS brand, p_size AS size FROM part")
both("o58", "SELECT page_id, parse_url(url, 'HOST') AS host, length(regexp_replace(html, '<[^>]*>', '')) AS n FROM pages", "SELECT page_id, regexp_extract(url, '^[a-z]+://([^/:?#]+)', 1) AS host, CAST(length(regexp_replace(html, '<[^>]*>', '', 'g')) AS INT) AS n FROM pages")


@register("o59")
def o59(spark, d):
    """Text vectors: hashed term frequencies of every document."""
    from pyspark.ml.feature import HashingTF, RegexTokenizer

    docs = S.table(spark, d, "documents").filter("text is not null").select("doc_id", "text")
    words = RegexTokenizer(inputCol="text", outputCol="words", pattern=r"\s+").transform(docs)
    return HashingTF(inputCol="words", outputCol="tf", numFeatures=1024).transform(words).select("doc_id", F.size("words").alias("words"))


@register("o05")
def o05(spark, d):
    """Generated frames and their edited copies: frames and mean level of each item."""
    parts = []
    for edit in EDITS:
        lines = generated_frames(spark, items=40, frames=17, edit=edit)
        parts.append(lines.groupBy("item_id").agg(F.count(F.lit(1)).alias("frames"), F.round(F.avg(F.expr("aggregate(intensity, 0D, (a, x) -> a + x) / size(intensity)")), 6).alias("level")).withColumn("edit", F.lit(edit)))
    out = parts[0]
    for p in parts[1:]:
        out = out.unionByName(p)
    return out


_GRAMS = """WITH lines AS (SELECT l_orderkey, CAST(row_number() OVER (PARTITION BY l_orderkey ORDER BY l_linenumber) AS INT) AS a, CAST(count(*) OVER (PARTITION BY l_orderkey) AS INT) AS n FROM lineitem)
SELECT l_orderkey, a - 1 AS gram_no, a, least(a + 1, n) AS b FROM lines WHERE a < n OR n = 1"""


@register("u6", _GRAMS)
def u6(spark, d):
    """Grams of two of every order's lines by the table function."""
    register_python(spark)
    S.table(spark, d, "lineitem").groupBy("l_orderkey").agg(F.count(F.lit(1)).cast("int").alias("n")).createOrReplaceTempView("order_lines")
    return spark.sql("SELECT l_orderkey, gram_no, frames[0] AS a, frames[1] AS b FROM order_lines, LATERAL qgrams(sequence(1, n), 2)")
