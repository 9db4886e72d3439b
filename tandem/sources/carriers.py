"""What the given tables stand for (items, audiences, content), and the same in
SQL. An item is a part, or the document of the same number; its audience are the
customers that bought it; its content are shipments, lines of text or vectors."""

from __future__ import annotations

from pyspark.sql import DataFrame, SparkSession
from pyspark.sql import Window as W
from pyspark.sql import functions as F

SOURCE_START, SOURCE_END = "2000-04-01", "2001-04-01"
TEST_MONTHS = ("2001-05-01", "2001-06-01", "2001-07-01", "2001-08-01")


def table(spark: SparkSession, sf_dir: str, name: str) -> DataFrame:
    return spark.read.parquet(f"{sf_dir}/{name}.parquet")


def _brand_number(col: str = "p_brand"):
    return F.substring(col, 7, 10).cast("int")


def purchases(spark: SparkSession, d: str) -> DataFrame:
    """Every purchased line with what the carriers filter by. Two columns of each
    wide table are read; joins are left to the planner (customer and part are
    broadcast only where their size allows it)."""
    lines = table(spark, d, "lineitem").select("l_orderkey", "l_partkey")
    orders = table(spark, d, "orders").select("o_orderkey", "o_custkey", "o_orderdate")
    customers = table(spark, d, "customer").select("c_custkey", "c_name", "c_nationkey", "c_mktsegment")
    parts = table(spark, d, "part").select("p_partkey", _brand_number().alias("brand_no"))
    rows = lines.join(orders, F.col("l_orderkey") == F.col("o_orderkey")).join(customers, F.col("o_custkey") == F.col("c_custkey")).join(parts, F.col("l_partkey") == F.col("p_partkey"))
    return rows.select(F.col("l_partkey").alias("item_id"), "l_orderkey", "c_name", "c_nationkey", "c_mktsegment", "brand_no", F.col("o_orderdate").alias("ts"))


def owners(spark: SparkSession, d: str) -> DataFrame:
    """The supplier of an item's least supplier key owns it."""
    least = table(spark, d, "lineitem").groupBy("l_partkey").agg(F.min("l_suppkey").alias("k"))
    suppliers = table(spark, d, "supplier").select("s_suppkey", "s_name")
    return least.join(suppliers, F.col("k") == F.col("s_suppkey")).select(F.col("l_partkey").alias("item_id"), F.col("s_name").alias("user"), F.lit(None).cast("timestamp").alias("ts"), F.lit("owner").alias("kind"))


def _comments(rows: DataFrame, user) -> DataFrame:
    return rows.select("item_id", user.alias("user"), "ts", F.lit("comment").alias("kind"))


def purchase(spark: SparkSession, d: str) -> DataFrame:
    return _comments(purchases(spark, d), F.col("c_name")).unionByName(owners(spark, d))


def _cohort_user():
    return F.concat_ws("-", F.col("c_nationkey").cast("string"), "c_mktsegment")


def _planted():
    return (F.col("c_nationkey") % 5 == F.col("brand_no") % 5) | (F.col("l_orderkey") % 97 == 0)


def cohort(spark: SparkSession, d: str) -> DataFrame:
    """Users are nation and market segment; five groups are planted, with some noise."""
    return _comments(purchases(spark, d).filter(_planted()), _cohort_user())


def nation_brand(spark: SparkSession, d: str) -> DataFrame:
    """Many components: customers buy only the brand of their nation's number."""
    return _comments(purchases(spark, d).filter(F.col("c_nationkey") + 1 == F.col("brand_no")), F.col("c_name"))


def dated(spark: SparkSession, d: str, test_filter: str = "none") -> DataFrame:
    """Cohort users by date: a planted source year, then four test months that
    are unfiltered, planted, or drift (groups 0 and 1 buy from each other)."""
    rows = purchases(spark, d).filter((F.col("ts") >= SOURCE_START) & (F.col("ts") < TEST_MONTHS[-1]))
    group, brand = F.col("c_nationkey") % 5, F.col("brand_no") % 5
    keep = {"none": F.lit(True), "planted": _planted(), "drift": _planted() | ((group < 2) & (brand < 2))}[test_filter]
    return _comments(rows.filter(F.when(F.col("ts") < SOURCE_END, _planted()).otherwise(keep)), _cohort_user())


def activity(spark: SparkSession, d: str) -> DataFrame:
    """(k, day) of the events' properties as items, numbered, and their users."""
    k = F.get_json_object("props", "$.k").cast("long")
    item = k * 100000 + F.datediff("ts", F.lit("2024-01-01").cast("date"))
    return table(spark, d, "events").select(item.cast("long").alias("item_id"), F.col("user_id").cast("string").alias("user"), "ts", F.lit("comment").alias("kind")).filter("item_id is not null and user is not null")


def shipments(spark: SparkSession, d: str, only: DataFrame | None = None) -> DataFrame:
    """Signatures in integers: lines of a part in order, a signature per year; v is
    the change of the discount in hundredths, its mass the quantity. `only`: (item_id)
    rows of a few items that are wanted."""
    order = W.partitionBy("l_partkey", "sig_no").orderBy("l_shipdate", "l_orderkey", "l_linenumber")
    lines = table(spark, d, "lineitem").select("l_partkey", "l_orderkey", "l_linenumber", "l_shipdate", F.year("l_shipdate").alias("sig_no"), F.round(F.col("l_discount") * 100).cast("long").alias("level"), F.col("l_quantity").cast("long").alias("mass"))
    if only is not None:
        lines = lines.join(F.broadcast(only.select(F.col("item_id").alias("l_partkey"))), "l_partkey", "left_semi")
    lines = lines.repartition("l_partkey")  # one exchange for the window, the sums and what gathers an item's series
    v = F.col("level") - F.lag("level").over(order)
    rows = lines.withColumn("v", v).filter("v is not null and mass > 0")
    return rows.groupBy(F.col("l_partkey").alias("item_id"), "sig_no", "v").agg(F.sum("mass").alias("mu_num"))


def _levels(words):
    """Sum of each word's code points modulo 256, as a column of its own: an explode
    of one element keeps the planner from working it out wherever it is used."""
    level = lambda w: F.aggregate(F.transform(F.split(w, ""), lambda c: F.ascii(c)), F.lit(0), lambda s, c: s + c) % 256
    return F.explode(F.array(F.transform(words, level))).alias("levels")


def _doc_levels(spark: SparkSession, d: str) -> DataFrame:
    """(item_id, sig_no, levels) of lines of at least four words."""
    lines = table(spark, d, "documents").filter("doc_id is not null and text is not null").select(F.col("doc_id").alias("item_id"), F.posexplode(F.split("text", "\n")).alias("sig_no", "line"))
    words = lines.select("item_id", "sig_no", F.explode(F.array(F.filter(F.split("line", " "), lambda w: w != ""))).alias("words"))
    return words.filter(F.size("words") >= 4).select("item_id", "sig_no", _levels("words"))


def _changes(rows: DataFrame) -> DataFrame:
    """Signatures of the words' changes in level, uniform mass."""
    n = F.size("levels") - 1
    steps = F.zip_with(F.slice("levels", F.lit(2), n), F.slice("levels", F.lit(1), n), lambda b, a: (b - a).cast("long"))
    return rows.select("item_id", "sig_no", F.explode(steps).alias("v")).groupBy("item_id", "sig_no", "v").agg(F.count(F.lit(1)).alias("mu_num"))


def doc_words(spark: SparkSession, d: str) -> DataFrame:
    """(item_id, sig_no, word_no, level): words of lines of at least four words; a
    word's level is the sum of its code points modulo 256."""
    return _doc_levels(spark, d).select("item_id", "sig_no", F.posexplode("levels").alias("word_no", "level"))


def doc_lines(spark: SparkSession, d: str) -> DataFrame:
    return _changes(_doc_levels(spark, d))


def grid(spark: SparkSession, d: str) -> DataFrame:
    """Frames of 8 x 8 blocks: five consecutive vectors make an item."""
    rows = table(spark, d, "embeddings").filter("vec_id is not null and embedding is not null")
    return rows.select((F.col("vec_id") / 5).cast("long").alias("item_id"), (F.col("vec_id") % 5).cast("int").alias("frame_no"), F.lit(8).alias("rows"), F.lit(8).alias("cols"), F.col("embedding").cast("array<double>").alias("intensity"))


def dialog(spark: SparkSession, d: str) -> DataFrame:
    """Conversations as items, turns as segments, words as in doc_words."""
    turns = table(spark, d, "conversations").filter("conv_id is not null and text is not null")
    words = turns.select(F.col("conv_id").alias("item_id"), F.col("turn").cast("int").alias("sig_no"), F.explode(F.array(F.filter(F.split("text", r"\s+"), lambda w: w != ""))).alias("words"))
    return _changes(words.filter(F.size("words") >= 4).select("item_id", "sig_no", _levels("words")))


def web(spark: SparkSession, d: str) -> DataFrame:
    """Pages as items owned by their host."""
    host = F.regexp_extract("url", r"^[a-z]+://([^/:?#]+)", 1)
    return table(spark, d, "pages").select(F.col("page_id").alias("item_id"), host.alias("user"), F.lit(None).cast("timestamp").alias("ts"), F.lit("owner").alias("kind"))


TOY = {"u1": (1, 3, 8), "u2": (3, 8), "u3": (2, 4, 5), "u4": (1, 4, 5), "u5": (4, 5, 6, 7)}


def toy(spark: SparkSession, d: str | None = None) -> DataFrame:
    """The worked example: five users, eight items."""
    rows = [(item, user, None, "comment") for user, items in TOY.items() for item in items]
    return spark.createDataFrame(rows, "item_id long, user string, ts timestamp, kind string")


LOADERS = {f.__name__: f for f in (purchase, cohort, nation_brand, dated, activity, web, toy)}


def load(spark: SparkSession, d: str, name: str) -> DataFrame:
    """Interactions of a carrier; unusable rows (a null item or user) are dropped."""
    return LOADERS[name](spark, d).filter("item_id is not null and user is not null")


def source_items(spark: SparkSession, d: str) -> DataFrame:
    """Ten query items: the five brands with the most lines, two of each brand's
    most bought items; short documents only."""
    docs = table(spark, d, "documents").filter("n_chars <= 20000").select("doc_id").distinct()
    lines = table(spark, d, "lineitem").groupBy("l_partkey").agg(F.count(F.lit(1)).alias("n"))
    parts = table(spark, d, "part").select("p_partkey", "p_brand")
    items = lines.join(parts, F.col("l_partkey") == F.col("p_partkey"))
    brands = items.groupBy("p_brand").agg(F.sum("n").alias("total")).orderBy(F.desc("total"), "p_brand").limit(5)
    best = F.row_number().over(W.partitionBy("p_brand").orderBy(F.desc("n"), "p_partkey"))
    chosen = items.join(docs, F.col("p_partkey") == F.col("doc_id"), "left_semi").withColumn("place", best).filter("place <= 2").join(F.broadcast(brands), "p_brand")
    number = F.row_number().over(W.orderBy(F.desc("total"), "p_brand", "place"))  # ten rows
    return chosen.select(number.alias("query_id"), F.col("p_partkey").alias("item_id"))


# The same in SQL, as the heads of oracle queries ---------------------------

_ROWS = """rows_ AS (
  SELECT l_partkey AS item_id, l_orderkey, c_name, c_nationkey, c_mktsegment, CAST(substr(p_brand, 7) AS INT) AS brand_no, o_orderdate AS ts
  FROM lineitem JOIN orders ON l_orderkey = o_orderkey JOIN customer ON o_custkey = c_custkey JOIN part ON l_partkey = p_partkey)"""
_PLANTED = "(c_nationkey % 5 = brand_no % 5 OR l_orderkey % 97 = 0)"
_COHORT_USER = "c_nationkey || '-' || c_mktsegment"

SQL_AUDIENCE = {
    "purchase": f"""{_ROWS}, audience AS (
  SELECT item_id, c_name AS usr FROM rows_
  UNION SELECT l_partkey, s_name FROM (SELECT l_partkey, min(l_suppkey) AS k FROM lineitem GROUP BY 1) JOIN supplier ON s_suppkey = k)""",
    "cohort": f"""{_ROWS}, audience AS (SELECT DISTINCT item_id, {_COHORT_USER} AS usr FROM rows_ WHERE {_PLANTED})""",
    "nation_brand": f"""{_ROWS}, audience AS (SELECT DISTINCT item_id, c_name AS usr FROM rows_ WHERE c_nationkey + 1 = brand_no)""",
    "toy": "audience(item_id, usr) AS (VALUES " + ", ".join(f"({i}::BIGINT, '{u}')" for u, items in TOY.items() for i in items) + ")",
}


def sql_dated(test_filter: str, start: str, end: str) -> str:
    keep = {"none": "TRUE", "planted": _PLANTED, "drift": f"({_PLANTED} OR (c_nationkey % 5 < 2 AND brand_no % 5 < 2))"}[test_filter]
    return f"""{_ROWS}, audience AS (SELECT DISTINCT item_id, {_COHORT_USER} AS usr FROM rows_
  WHERE ts >= '{start}' AND ts < '{end}' AND CASE WHEN ts < '{SOURCE_END}' THEN {_PLANTED} ELSE {keep} END)"""


SQL_EDGES = """edges AS (
  SELECT a.usr AS lo, b.usr AS hi, count(*) AS weight FROM audience a JOIN audience b ON a.item_id = b.item_id AND a.usr < b.usr GROUP BY 1, 2)"""

SQL_SOURCES = """line_counts AS (SELECT l_partkey, count(*) AS n FROM lineitem GROUP BY 1),
items_ AS (SELECT p_partkey, p_brand, n FROM line_counts JOIN part ON l_partkey = p_partkey),
brands_ AS (SELECT p_brand, sum(n) AS total FROM items_ GROUP BY 1 ORDER BY total DESC, p_brand LIMIT 5),
placed_ AS (
  SELECT *, row_number() OVER (PARTITION BY p_brand ORDER BY n DESC, p_partkey) AS place FROM items_
  WHERE p_partkey IN (SELECT doc_id FROM documents WHERE n_chars <= 20000)),
sources AS (
  SELECT CAST(row_number() OVER (ORDER BY total DESC, p_brand, place) AS INT) AS query_id, p_partkey AS item_id
  FROM placed_ JOIN brands_ USING (p_brand) WHERE place <= 2)"""

SQL_SHIPMENTS = """cuboids AS (
  SELECT item_id, sig_no, v, CAST(sum(mass) AS BIGINT) AS mu_num FROM (
    SELECT l_partkey AS item_id, CAST(year(l_shipdate) AS INT) AS sig_no, CAST(l_quantity AS BIGINT) AS mass,
           CAST(round(l_discount * 100) AS BIGINT) - lag(CAST(round(l_discount * 100) AS BIGINT)) OVER (
             PARTITION BY l_partkey, year(l_shipdate) ORDER BY l_shipdate, l_orderkey, l_linenumber) AS v
    FROM lineitem) WHERE v IS NOT NULL AND mass > 0 GROUP BY 1, 2, 3)"""
