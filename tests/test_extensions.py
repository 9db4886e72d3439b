"""Table functions, the Python aggregate, generated frames and keyed state."""

import collections
import itertools

import pandas as pd
import pytest
from pyspark.sql import functions as F

from tandem.functions.python import QGrams, average_precision_udaf, precision_sum, register_python
from tandem.operators import emd as E
from tandem.sources import carriers as S
from tandem.sources.generated import generated_frames
from tandem.streaming import activity as T
from tandem.streaming import keyed as K

from .conftest import DATA

DAY = 86_400_000


def test_grams():
    assert list(QGrams().eval([4, 5, 6], 2)) == [(0, [4, 5]), (1, [5, 6])]
    assert list(QGrams().eval([4], 3)) == [(0, [4, 4, 4])]
    assert list(QGrams().eval(None, 2)) == list(QGrams().eval([], 2)) == []
    with pytest.raises(ValueError):
        list(QGrams().eval([1], 0))


def test_signature_pairs_in_sql(spark):
    register_python(spark)
    series = "array(named_struct('n', {}, 'c', array(named_struct('v', 0D, 'mu', 0.5D), named_struct('v', {}D, 'mu', 0.5D))))"
    rows = spark.sql(f"SELECT * FROM signature_pairs({series.format(1, 2)}, {series.format(7, 6)})").collect()
    assert [(r.left_sig, r.right_sig) for r in rows] == [(1, 7)]
    assert rows[0].emd == pytest.approx(E.line_emd([(0, 0.5), (2, 0.5)], [(0, 0.5), (6, 0.5)])) and rows[0].simc == pytest.approx(1 / 3)
    assert spark.sql(f"SELECT * FROM signature_pairs(array(), {series.format(7, 6)})").count() == 0


def test_average_precision_of_the_example(spark):
    assert precision_sum(pd.Series([3, 1, 2]), pd.Series([1, 1, 0])) == pytest.approx(5 / 3)
    rows = spark.createDataFrame([(1, 1, 1), (1, 2, 0), (1, 3, 1), (2, 1, None)], "q int, rank int, rel int")
    got = {r.q: r.ap for r in rows.groupBy("q").agg(average_precision_udaf()("rank", "rel").alias("ap")).collect()}
    assert got == {1: pytest.approx(5 / 3), 2: 0.0}


def test_generated_frames(spark):
    plain = {(r.item_id, r.frame_no): r.intensity for r in generated_frames(spark, items=5, frames=9, tasks=3).collect()}
    assert set(plain) == set(itertools.product(range(5), range(9))) and all(len(v) == 64 for v in plain.values())
    turned = {(r.item_id, r.frame_no): r.intensity for r in generated_frames(spark, items=5, frames=9, edit="reverse").collect()}
    assert all(turned[i, n] == plain[i, 8 - n] for i, n in plain)
    bright = generated_frames(spark, items=5, frames=9, edit="offset").collect()
    assert all([x - 10 for x in r.intensity] == plain[r.item_id, r.frame_no] for r in bright)
    assert generated_frames(spark, items=5, frames=9, edit="drop").count() == 35
    assert generated_frames(spark, items=0).count() == 0
    with pytest.raises(Exception, match="edit is one of"):
        generated_frames(spark, edit="blur").count()


def stays(rows, horizon):
    """(item) -> [(start, end, user)] of every stay."""
    visits = collections.defaultdict(list)
    for item, user, at in rows:
        visits[item, user].append(at)
    out = collections.defaultdict(list)
    for (item, user), times in visits.items():
        start = last = None
        for t in sorted(times):
            if start is not None and t >= last + horizon:
                out[item].append((start, last + horizon, user))
                start = None
            start, last = (t if start is None else start), t
        out[item].append((start, last + horizon, user))
    return out


def test_live_connections_against_stays(spark):
    log = [tuple(r) for r in T.drain(K.live_connections(T.events(spark, DATA), days=3), "live").select("item", "lo", "hi", "change", F.unix_millis("at")).collect()]
    rows = S.table(spark, DATA, "events").select(F.get_json_object("props", "$.k").cast("long"), "user_id", F.unix_millis(F.col("ts").cast("timestamp"))).collect()
    meet, part = collections.Counter(), collections.Counter()
    for item, each in stays(rows, 3 * DAY).items():
        for (s, e, u), (t, f, v) in itertools.combinations(each, 2):
            if u != v and s < f and t < e:
                meet[item, min(u, v), max(u, v), max(s, t)] += 1
                part[item, min(u, v), max(u, v), min(e, f)] += 1
    assert meet and collections.Counter((i, a, b, t) for i, a, b, c, t in log if c == 1) == meet
    gone = collections.Counter((i, a, b, t) for i, a, b, c, t in log if c == -1)
    passed = max(at for _, _, at in rows) - DAY
    assert not gone - part and not collections.Counter({k: n for k, n in part.items() if k[3] <= passed}) - gone
    weights = collections.Counter()
    for i, a, b, c, _ in log:
        weights[i, a, b] += c
    assert set(weights.values()) <= {0, 1}


def test_replay_refreshes_and_returns():
    seen = {}
    assert K.replay(seen, [(0, 1), (1, 2), (2, 1), (11, 3)], 10) == [(1, 2, 1, 1), (1, 2, -1, 11), (1, 3, 1, 11)]
    assert seen == {1: 2, 3: 11} and K.expire(seen, 12, 10) == [(1, 3, -1, 12)] and seen == {3: 11}


def test_maintained_stream_goes_on_after_a_restart(spark, tmp_path):
    from tandem.operators import maintenance as M

    rows = [(i, f"u{(i * 7 + j * j) % 12}", "2024-01-0" + str(1 + i % 9)) for i in range(40) for j in range(4)]
    base = spark.createDataFrame(rows, "item_id long, user string, day string").select("item_id", "user", F.col("day").cast("timestamp").alias("ts"))
    state = M.start_state(base, "2024-01-01", "2024-01-06", 4)
    periods = [base.filter(f"day(ts) = {day}").select("item_id", "user") for day in (6, 7, 8)]

    def run(root, parts, start):
        for n, p in enumerate(parts):
            p.coalesce(1).write.mode("append").parquet(f"{root}/periods")
        return T.maintain_stream(spark, f"{root}/periods", "item_id long, user string", start, f"{root}/state")[0]

    whole = run(tmp_path / "a", periods, state)
    run(tmp_path / "b", periods[:1], state)
    again = run(tmp_path / "b", periods[1:], None)  # a new driver has no state in memory
    for name in ("membership", "edges", "histogram", "chains", "postings"):
        one, two = getattr(whole, name), getattr(again, name)
        assert sorted(map(str, one.collect())) == sorted(map(str, two.select(one.columns).collect())), name
    fresh = M.postings(M.histograms(again.audience, again.membership))
    assert sorted(map(tuple, fresh.collect())) == sorted(map(tuple, again.postings.select(fresh.columns).collect()))
    table = M.chains(again.membership, again.size)
    assert sorted(map(str, table.collect())) == sorted(map(str, again.chains.select(table.columns).collect()))
