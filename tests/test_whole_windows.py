"""Every event opens a window."""

from datetime import datetime, timedelta

from lexdep.plans.queries import windows_of


def test_every_event_opens_a_window(spark):
    start = datetime(2024, 1, 1, 1, 30)
    events = [(i, i % 2, start + timedelta(minutes=25 * i)) for i in range(20)]
    found = windows_of(spark.createDataFrame(events, "event_id long, user_id long, ts timestamp_ntz")).collect()
    assert sorted(map(tuple, found)) == sorted((e, w) for e, u, t in events for w, v, o in events if u == v and o <= t < o + timedelta(hours=2))
