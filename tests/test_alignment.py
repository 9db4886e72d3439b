"""Blocks of matrices against the scalar forms, and work that must not grow with the square."""

import numpy as np
from pyspark.sql import functions as F

from tandem.operators import alignment as L
from tandem.operators import emd as E
from tandem.sources import carriers as S

DATA = "/root/testdata/sf0.001"


def _random(seed, span, most, rows=300, items=20):
    r = np.random.default_rng(seed)
    item = np.sort(np.concatenate([np.arange(items), r.integers(0, items, rows)]))
    return item, r.integers(0, 4, len(item)), r.integers(-span, span + 1, len(item)), r.integers(1, most + 1, len(item))


def _bags(s, i):
    return [(s.v[s.start[k] : s.end[k]].astype(float), s.mu[s.start[k] : s.end[k]] / s.mass[k]) for k in range(s.first[i], s.first[i] + s.count[i])]


def test_blocks_equal_the_scalar_forms():
    for span, most in ((10, 50), (255, 1), (255, 3)):
        a, b = L.Signatures(*_random(1, span, most, 30, 3), 3), L.Signatures(*_random(2, span, most), 20)
        found = L.distances(a, b)
        step = np.arange(b.count.max())[:, None]
        columns = np.where(step < b.count, b.first + step, 0)
        for q in range(3):
            mine = slice(a.first[q], a.first[q] + a.count[q])
            table = np.take(found[mine], columns, axis=1)
            every = L.dtw(table, b.count), L.erp(table, b.count, a.gap[mine], b.gap[columns])
            for i in range(20):
                cost = E.cost_matrix(_bags(a, q), _bags(b, i))
                gaps = b.gap[b.first[i] : b.first[i] + b.count[i]]
                assert np.allclose([every[0][i], every[1][i]], [E.dtw(cost), E.erp(cost, a.gap[mine], gaps)])


def test_all_measures_cross_once(spark):
    """w2: one Python step scores three measures (there were one a measure, an item once a query), same rows as the long forms."""
    docs = spark.createDataFrame([(1, "a b c d\ne f g h i\nx"), (2, "a b c d\nq r s t u"), (3, "h g f e\nd c b a"), (3, "h g f e k"), (4, None), (5, "a b")], "doc_id long, text string")
    listed = L.doc_series(docs)
    queries = spark.createDataFrame([(1, 1), (2, 3)], "query_id int, item_id long")
    scored = L.scores(queries, listed, theta=0.01)
    assert scored._jdf.queryExecution().executedPlan().toString().count("MapInArrow") == 2  # texts to series, series to scores
    cuboids = L.cuboids_of(listed)
    lines = E.line_signatures(cuboids)
    long = E.series(E.near_lines(queries, lines, 0.01), lines.groupBy("item_id").agg(F.count(F.lit(1)).alias("n")))
    rows = lambda df, c: sorted((r["query_id"], r["item_id"], round(r[c], 9)) for r in df.collect() if r[c] is not None)
    assert rows(scored, "mutual") == rows(long, "content") != []
    for m in ("dtw", "erp"):
        assert rows(scored, m) == rows(E.aligned(queries, E.as_series(cuboids), m), "content")


def test_shared_shingles(spark):
    assert len(L.shingles(["a b c d e f a b c d e"])[1]) == 6 and len(L.shingles(["a b", "", "b a"])[1]) == 2
    docs = spark.createDataFrame([(1, "a b c d e f"), (2, "b c d e f g"), (3, "a b"), (4, "b a")], "item_id long, text string")
    asked = docs.filter("item_id in (1, 3)").withColumn("query_id", F.col("item_id").cast("int"))
    assert [tuple(r) for r in L.shared_shingles(asked.select("query_id", "item_id", "text"), docs).collect()] == [(1, 2, 2, 2, 1)]


def test_alignment_reads_the_lines_in_one_exchange(spark):
    """b6: the window, the sums and the gathering of an item's series share one exchange, and an item meets no query before Python."""
    plan = L.scores(S.source_items(spark, DATA), L.flat_series(S.shipments(spark, DATA)), ("erp",))._jdf.queryExecution().executedPlan().toString().split("Initial Plan")[0]
    assert plan.count("Exchange hashpartitioning") == 1 and "Join" not in plan
