"""Worked examples, brute force and invariants of the engine's methods."""

import itertools
import random

import numpy as np
import pytest
from pyspark.sql import Window as W
from pyspark.sql import functions as F

from tandem.operators import audience as A
from tandem.operators import communities as C
from tandem.operators import emd as E
from tandem.operators import evaluation as V
from tandem.operators import histogram as H
from tandem.operators import namehash as N
from tandem.operators import zindex as Z
from tandem.sources import carriers as S


def toy(spark):
    return A.audience(S.toy(spark))


def test_worked_graph_and_communities(spark):
    nodes, edges = A.interest_graph(toy(spark))
    assert {(r.lo, r.hi, r.weight) for r in edges.collect()} == {("u1", "u2", 2), ("u1", "u4", 1), ("u3", "u4", 2), ("u3", "u5", 2), ("u4", "u5", 2)}
    ranked = C.hierarchy(nodes, edges).cache()
    for k, groups in ((2, [{"u1", "u2"}, {"u3", "u4", "u5"}]), (3, [{"u1"}, {"u2"}, {"u3", "u4", "u5"}]), (9, [{u} for u in S.TOY])):
        found = {}
        for r in C.at_k(nodes, ranked, k).collect():
            found.setdefault(r.community, set()).add(r.user)
        assert sorted(map(sorted, found.values())) == sorted(map(sorted, groups))
    with pytest.raises(ValueError):
        C.at_k(nodes, ranked, 0)


def test_histogram_score_of_the_example(spark):
    nodes, edges = A.interest_graph(toy(spark))
    hist = H.histograms(toy(spark), C.extract(nodes, edges, 2))
    queries = spark.createDataFrame([(1, 1), (2, 2)], "query_id int, item_id long")
    approx = {(r.query_id, r.item_id): r.approx for r in H.similarity(queries, hist).collect()}
    assert approx[1, 3] == pytest.approx(1 / 3) and approx[2, 6] == 1.0
    exact = {(r.query_id, r.item_id): r.jaccard for r in A.jaccard(queries, toy(spark)).collect()}
    assert exact[1, 3] == pytest.approx(1 / 3) and (2, 6) not in exact
    assert all(approx[k] >= v - 1e-12 for k, v in exact.items())


def test_forest_equals_literal_deletion(spark):
    rng = random.Random(4)
    users = [f"u{i:02d}" for i in range(14)]
    rows = [(a, b, rng.randint(1, 4)) for a, b in itertools.combinations(users, 2) if rng.random() < 0.3]
    edges = spark.createDataFrame(rows, "lo string, hi string, weight long")
    nodes = spark.createDataFrame([(u,) for u in users], "user string")
    ranked = C.hierarchy(nodes, edges).cache()
    for k in (1, 3, 6, 14):
        a = {r.user: r.community for r in C.at_k(nodes, ranked, k).collect()}
        assert a == {r.user: r.community for r in C.delete_literally(nodes, edges, k).collect()}
    b = {(r.lo, r.hi) for r in C.boruvka(nodes, edges).collect()}
    assert b == {(r.lo, r.hi) for r in ranked.collect()}


def test_distance_kernels_agree():
    rng = np.random.default_rng(2)
    assert E.line_emd([(0, 1)], [(3, 1)]) == 3 and E.line_emd([(0, 0.5), (2, 0.5)], [(1, 1)]) == 1
    for _ in range(40):
        bags = []
        for _ in range(2):
            m = rng.random(rng.integers(1, 5)) + 0.1
            bags.append([(float(v), float(w)) for v, w in zip(rng.integers(-5, 6, len(m)), m / m.sum(), strict=True)])
        assert E.transport(*bags) == pytest.approx(E.line_emd(*bags), abs=1e-9)
        assert E.line_emd(*[[(v + 7, m) for v, m in b] for b in bags]) == pytest.approx(E.line_emd(*bags))
    with pytest.raises(ValueError):
        E.transport([(0, 0.0)], [(1, 1.0)])


def test_assignment_is_optimal():
    rng = np.random.default_rng(3)
    for n, m in ((1, 1), (3, 3), (3, 5), (4, 2)):
        s = rng.random((n, m)) + 0.01
        best = max(sum(s[i, j] for i, j in zip(range(n), p, strict=False)) if n <= m else 0 for p in itertools.permutations(range(m), min(n, m))) if n <= m else None
        got = sum(s[i, j] for i, j in E.greedy_or_optimal(s, "optimal"))
        if best is not None:
            assert got == pytest.approx(best)
        assert got >= sum(s[i, j] for i, j in E.greedy_or_optimal(s, "greedy")) - 1e-9


def test_alignments():
    cost = np.array([[0.0, 2.0], [3.0, 1.0]])
    assert E.dtw(cost) == 1.0
    assert E.erp(cost, np.array([1.0, 1.0]), np.array([1.0, 1.0])) == 1.0


def test_chains_find_every_name(spark):
    rows = spark.createDataFrame([(f"name{i}", i % 7) for i in range(200)], "user string, community int")
    size = N.table_size(200)
    found = N.lookup(rows.select("user"), N.chains(rows, size), size)
    assert {(r.user, r.community) for r in found.collect()} == {(r.user, r.community) for r in rows.collect()}
    assert N.lookup(spark.createDataFrame([("nobody",)], "user string"), N.chains(rows, size), size).count() == 0


def test_precision_of_the_example(spark):
    run = spark.createDataFrame([("s", 1, i + 1, i, 0.0) for i in range(3)], "scheme string, query_id int, rank int, item_id long, score double")
    ratings = spark.createDataFrame([(1, 0, 1, 5), (1, 1, 1, 3), (1, 2, 1, 5)], "query_id int, item_id long, evaluator int, rating int")
    assert V.average_precision(run, ratings, 3).first().ap == pytest.approx(5 / 3)
    assert V.average_precision(run, ratings, 3, normalize="retrieved").first().ap == pytest.approx(5 / 6)
    assert V.average_rating(run, ratings, 3).first().value == pytest.approx(13 / 3)
    assert V.accuracy(run, ratings, 3).first().value == pytest.approx(2 / 3)


def test_fusion_of_the_example(spark):
    from tandem.plans.fusion import fuse

    c = spark.createDataFrame([(1, 1, 0.2)], "query_id int, item_id long, content double")
    a = spark.createDataFrame([(1, 1, 0.4), (1, 2, 0.5)], "query_id int, item_id long, audience double")
    got = {r.item_id: r.fused for r in fuse(c, a).collect()}
    assert got[1] == pytest.approx(0.34) and got[2] == pytest.approx(0.35)
    assert {r.item_id: r.fused for r in fuse(c, a, omega=0.0).collect()}[2] == 0.0


def test_empty_and_null_interactions(spark):
    rows = spark.createDataFrame([(None, "a", None, "comment"), (1, None, None, "comment")], "item_id long, user string, ts timestamp, kind string")
    nodes, edges = A.interest_graph(A.audience(rows))
    assert nodes.count() == 0 and edges.count() == 0
    assert C.components(nodes, edges).count() == 0


def test_scan_is_pruned_and_filters_are_pushed(spark):
    from tests.conftest import DATA

    df = S.table(spark, DATA, "lineitem").filter(F.col("l_quantity") > 45).select("l_orderkey")
    plan = df._jdf.queryExecution().executedPlan().toString()
    assert "PushedFilters: [IsNotNull(l_quantity), GreaterThan(l_quantity,45.0)]" in plan
    assert "ReadSchema: struct<l_orderkey:bigint,l_quantity:double>" in plan


def test_sql_functions(spark):
    from tandem.functions.sql import register_all

    register_all(spark)
    row = spark.sql("SELECT audience_jaccard(array('a','b'), array('b','c')) AS j, common_prefix(5, 4, 12) AS p, fused_relevance(0.2D, 0.4D, 0.7D) AS f").first()
    assert row.j == pytest.approx(1 / 3) and row.p == 11 and row.f == pytest.approx(0.34)


@pytest.mark.parametrize("per_sig", [1, 3, 200])
def test_z_neighbours_equal_brute_force(spark, per_sig):
    rng, bits = random.Random(7), 8
    rows = [(t, rng.choice([rng.randrange(256), 15, 16]), i, s) for t in range(2) for i in range(30) for s in range(1 + i % 4)]
    queries = [(1, 3), (2, 8), (3, 29), (4, 99)]
    want = {}
    for q, item in queries:
        for t in range(2):
            tree = sorted(r[1:] for r in rows if r[0] == t)
            for z, _, s in [r for r in tree if r[1] == item]:
                before = [r for r in tree if r[1] != item and r < (z, item, s)][-per_sig:]
                behind = [r for r in tree if r[1] != item and r > (z, item, s)][:per_sig]
                for r in before + behind:
                    want[q, r[1]] = max(want.get((q, r[1]), 0), bits - (r[0] ^ z).bit_length())
    index = spark.createDataFrame(rows, "tree int, z long, item_id long, sig_no int")
    found = Z.neighbours(index, spark.createDataFrame(queries, "query_id int, item_id long"), bits, per_sig=per_sig)
    assert {(r.query_id, r.item_id): r.prefix_len for r in found.collect()} == want


def test_lookups_of_w7_are_counted(spark):
    from tandem.plans import catalog_evaluation as P
    from tests.conftest import DATA

    items, members = P.cohort_members(spark, DATA, 60)
    members = members.cache()
    size = N.table_size(members.count())
    table = N.chains(members, size)
    users = S.source_items(spark, DATA).join(items, "item_id").select("user")
    asked = [r.user for r in users.collect()]
    by_community = sorted((r.community, r.user) for r in members.collect())
    place = {user: n + 1 for n, (_, user) in enumerate(by_community)}
    chains = {e.key: e.pos for r in table.collect() for e in r.chain}
    total = lambda found: found.agg(F.sum("compared")).first()[0]
    assert asked
    assert total(N.lookup_scan(users, members)) == sum(place[u] for u in asked)
    assert total(N.lookup(users, table, size)) == sum(chains[u] for u in asked)


def test_near_lines_against_all_pairs(spark):
    rng = random.Random(9)
    rows = [(i, s, v, rng.randint(1, 3)) for i in range(12) for s in range(3) for v in sorted(rng.sample(range(-9, 10), 4))]
    cuboids = spark.createDataFrame(rows, "item_id long, sig_no int, v long, mu_num long")
    queries = spark.createDataFrame([(1, 0), (2, 5)], "query_id int, item_id long")
    bags = {}
    for i, s, v, m in rows:
        bags.setdefault((i, s), []).append((v, m))
    bags = {k: [(v, m / sum(x for _, x in bag)) for v, m in bag] for k, bag in bags.items()}
    want = {}
    for q, asked in ((1, 0), (2, 5)):
        for a, b in itertools.product(bags, bags):
            simc = 1 / (1 + E.line_emd(bags[a], bags[b]))
            if a[0] == asked and b[0] != asked and simc >= 0.3:
                want[q, b[0], a[1], b[1]] = simc
    found = {(r.query_id, r.item_id, r.left_sig, r.right_sig): r.simc for r in E.near_lines(queries, E.line_signatures(cuboids), 0.3).collect()}
    assert found.keys() == want.keys() and len(want) > 10
    assert all(found[k] == pytest.approx(want[k]) for k in want)


def test_changes_of_level_follow_the_words(spark):
    from tests.conftest import DATA

    order = W.partitionBy("item_id", "sig_no").orderBy("word_no")
    words = S.doc_words(spark, DATA).withColumn("v", (F.col("level") - F.lag("level").over(order)).cast("long")).filter("v is not null")
    want = words.groupBy("item_id", "sig_no", "v").agg(F.count(F.lit(1)).alias("mu_num"))
    found = S.doc_lines(spark, DATA)
    assert found.count() > 0 and found.exceptAll(want).isEmpty() and want.exceptAll(found).isEmpty()
