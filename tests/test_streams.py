"""Replays of messages whose ids do not follow their time."""

import datetime as dt

from refweft.operators import relational as R
from refweft.sources.tables import SCHEMAS, load
from refweft.streaming import messages as S


def test_interval_pairs_of_ids_out_of_order(spark, tmp_path):
    """Every replayed file would reach over all days if ids told the order, and what is behind the watermark is dropped."""
    n, start = 400, dt.datetime(2024, 1, 1)
    names = [c.split()[0] for c in SCHEMAS["events"].split(",")]
    rows = []
    for i in range(n):
        known = {"event_id": i * 137 % n, "ts": start + dt.timedelta(hours=2 * (i // 2), minutes=20 * (i % 2)), "user_id": i // 2 % 5, "event_type": "purchase" if i % 2 else "view"}
        rows.append(tuple(known.get(c) for c in names))
    spark.createDataFrame(rows, SCHEMAS["events"]).write.parquet(f"{tmp_path}/events.parquet")
    want = sorted(map(tuple, R.interval_pairs(load(spark, str(tmp_path), "events"), "view", "purchase").collect()))
    got = sorted(map(tuple, S.replay_interval_pairs(spark, str(tmp_path), "view", "purchase").collect()))
    assert len(want) == n // 2 and got == want
