"""Pairs that are worked out in bounded memory and without meeting all others."""

import datetime

from pyspark.sql import functions as F

from tandem.operators import audience as A
from tandem.plans import catalog_content as X
from tandem.plans import catalog_evaluation as V
from tandem.streaming import activity as T
from tandem.streaming import keyed as K

DATA = "/root/testdata/sf0.001"


def test_frames_are_bounded_and_made_on_demand():
    """s7: an item's changes go out in frames, the first before the last user is read."""
    read = []

    def rows():
        for u in range(2000):
            read.append(u)
            yield u, u

    out = K.frames(7, K.blocks({}, rows(), 10**9), 1000)
    first = next(out)
    assert len(read) < 100 and 1000 <= len(first) < 1100
    rest = [len(f) for f in out]
    assert max(rest) < 3000 and len(first) + sum(rest) == 2000 * 1999 // 2
    some = [(0, 1), (1, 2), (2, 1), (11, 3), (30, 1), (30, 4)]
    whole = [tuple(map(int, r)) for f in K.frames(7, K.blocks({}, some, 10), 1) for r in zip(f["lo"], f["hi"], f["change"], f["at"].astype("datetime64[ms]").astype("int64"))]
    assert whole == K.replay({}, some, 10)


def test_self_join_of_copies(spark):
    """m23b: equal items meet as one class, and every pair comes out."""
    sets = {i: {"u1", "u2", "u3"} for i in range(1, 6)} | {6: {"u1", "u2"}, 7: {"u4"}, 8: {"u2", "u3", "u4", "u5"}, 9: {"u4", "u5"}, 10: {"u4"}}
    items = spark.createDataFrame([(i, u) for i, s in sets.items() for u in s], "item_id long, user string")
    for num, den in ((1, 2), (2, 3), (1, 1), (1, 4)):
        expected = sorted((a, b, len(x & y), len(x | y)) for a, x in sets.items() for b, y in sets.items() if a < b and len(x & y) * den >= len(x | y) * num and x & y)
        found = A.jaccard_self_join(items, num, den)
        assert sorted(map(tuple, found.collect())) == expected
    assert "array_intersect" in found._jdf.queryExecution().toString()


def test_meetings_by_slots(spark, tmp_path):
    """s6: visits are joined by item and slot of time; rows as by brute force, borders included."""
    start = datetime.datetime(2024, 1, 1)
    rows = [(i, start + datetime.timedelta(minutes=m), u, k) for i, (m, u, k) in enumerate([(0, 1, 1), (30, 2, 1), (31, 3, 1), (59, 1, 1), (60, 4, 1), (61, 4, 2), (89, 5, 1), (61, 6, 2), (200, 7, 1)])]
    events = [(i, t, u, "view", 0.0, '{"k": %d}' % k) for i, t, u, k in rows]
    spark.createDataFrame(events, T.EVENTS).coalesce(1).write.parquet(f"{tmp_path}/events.parquet")
    stream = T.meetings(T.events(spark, str(tmp_path)), T.events(spark, str(tmp_path)))
    assert "slot" in stream._jdf.queryExecution().logical().toString()
    half = datetime.timedelta(minutes=30)
    expected = sorted((a[3], a[2], b[2], a[1], b[1]) for a in rows for b in rows if a[3] == b[3] and a[2] < b[2] and abs(a[1] - b[1]) <= half)
    found = T.drain(stream, "s6").withColumns({c: F.date_format(c, "yyyy-MM-dd HH:mm") for c in ("t1", "t2")})
    assert sorted(map(tuple, found.collect())) == [(k, x, y, f"{s:%Y-%m-%d %H:%M}", f"{t:%Y-%m-%d %H:%M}") for k, x, y, s, t in expected]


def test_level_content_is_the_content_score(spark):
    """w8: content of all signatures in one Python step, the scores of the long form."""
    share, score, _ = list(V.levels(spark, DATA))[3]
    rows = lambda df: sorted((r["query_id"], r["item_id"], round(r["content"], 9)) for r in df.collect())
    found = score["content"]()
    assert share == 100 and "MapInArrow" in found._jdf.queryExecution().toString()
    assert rows(found) == rows(X.content(spark, DATA))
