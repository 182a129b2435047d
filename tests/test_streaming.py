"""The stream queries against plain methods on their own events."""

import datetime as dt

import numpy as np
import pandas as pd
import pytest

from cohist.operators import forest
from cohist.schema import LIVE
from cohist.streaming import incremental


@pytest.fixture(scope="module")
def events(spark, tmp_path_factory):
    """January 2024, in time order; some of the events fall on its last days."""
    r, path = np.random.default_rng(6), str(tmp_path_factory.mktemp("events"))
    at = np.sort(r.choice(31 * 86400, 1500, replace=False))
    ts = [dt.datetime(2024, 1, 1) + dt.timedelta(seconds=int(x)) for x in at]
    p = pd.DataFrame({"event_id": np.arange(1500), "ts": ts, "user_id": r.integers(1, 25, 1500), "event_type": r.choice(["view", "buy"], 1500), "value": 1.0, "props": "{}"})
    spark.createDataFrame(p, incremental.EVENT).write.parquet(f"{path}/events.parquet")
    return path, p


def test_all_closed_days(spark, events):
    path, p = events
    day = (p.ts - pd.Timestamp(0)).dt.days
    closed = (day + 1) * 86400 <= (p.ts.max() - pd.Timestamp(0)).total_seconds() - 3600
    want = p[closed].assign(day=day[closed]).groupby(["event_type", "day"]).agg(events=("user_id", "size"), users=("user_id", "nunique")).reset_index()
    got = incremental.daily_counts(spark, path).toPandas()
    assert want.day.max() == 19752 and sorted(map(tuple, got[want.columns].values.tolist())) == sorted(map(tuple, want.values.tolist()))


def test_state_holds_the_forest(spark, events):
    """Links and expiries per event type as by the sweep over all links at once, and a forest at the end."""
    path, p = events
    rows = []
    for k, (_, g) in enumerate(sorted(p.groupby("event_type"))):
        g, seen = g.sort_values(["ts", "event_id"]), set()
        for a, b, ts in zip(g.user_id, g.user_id[1:], g.ts[1:]):
            if a != b:
                seen.add((min(a, b), max(a, b), int((ts - pd.Timestamp("2024-01-01")).total_seconds() // 3600) + 1))
        rows += [(k, int(u), int(v), t, t) for u, v, t in seen]
    want = forest.expire(spark.createDataFrame(rows, "k int, u long, v long, t1 int, t2 int"), 1).toPandas()
    got = incremental.stateful_forest(spark, path).toPandas()
    got["k"] = got.event_type.map({"buy": 0, "view": 1})
    said = lambda x, t: sorted(zip(x.k, x.u, x.v, x[t], x.tau))
    assert said(got, "t") == said(want, "t1")
    assert all((g.tau == LIVE).sum() < 24 and (g.tau < LIVE).any() for _, g in got.groupby("k"))


def test_state_goes_on_after_a_restart(spark, tmp_path):
    """Batches out of order, one of them twice, each by a new state object on the same folder: the forest of all edges."""
    r = np.random.default_rng(9)
    edges = sorted({(int(min(a, b)), int(max(a, b)), int(t)) for a, b, t in zip(r.integers(0, 12, 300), r.integers(12, 24, 300), r.integers(1, 41, 300))})
    batches = [[e for e in edges if lo < e[2] <= hi] for lo, hi in ((0, 10), (20, 30), (10, 20), (30, 40))]
    path = str(tmp_path / "state")
    for n, rows in enumerate(batches):
        for _ in range(2):  # the second time is known by its number
            incremental.ForestState(spark, path, delay=3, replay=True).advance(spark.createDataFrame(rows, "u long, v long, t int"), n)
    state = incremental.ForestState(spark, path, delay=3, replay=True)
    assert state.late > 0 and state.tick == 37 and {x.t for x in state.waiting.collect()} == {38, 39, 40}
    state.close()
    links = spark.createDataFrame([(0, u, v, t, t) for u, v, t in edges], "k int, u long, v long, t1 int, t2 int")
    assert sorted(map(tuple, incremental.ForestState(spark, path).rows.collect())) == sorted(map(tuple, forest.expire(links, 1).collect()))


def test_late_edges_are_left_out_without_replay(spark):
    state = incremental.ForestState(spark)
    state.advance(spark.createDataFrame([(1, 2, 5)], "u long, v long, t int"), 0)
    state.advance(spark.createDataFrame([(1, 3, 4), (2, 3, 6)], "u long, v long, t int"), 1)
    assert state.late == 1 and {(x.u, x.v) for x in state.rows.collect()} == {(1, 2), (2, 3)}
