"""The event sequence goes on across midnight and over days without events."""

from collections import Counter
from datetime import datetime

from graphshard.sources.fixtures import user_step


def test_steps_cross_days(spark, tmp_path):
    at = ["2024-01-01 10:00", "2024-01-01 23:59", "2024-01-02 00:01", "2024-01-02 00:01", "2024-01-05 08:00", "2024-01-06 09:00", "2024-01-06 09:30"]
    users = [1, 2, 3, 4, 2, 2, 3]
    rows = [(i, u, datetime.fromisoformat(t)) for i, (u, t) in enumerate(zip(users, at, strict=True))]
    spark.createDataFrame(rows[::-1], "event_id long, user_id long, ts timestamp").write.parquet(str(tmp_path / "events.parquet"))
    got = {(r["src"], r["dst"]): r["mult"] for r in user_step(spark, str(tmp_path)).edges.collect()}
    assert got == Counter((a, b) for a, b in zip(users, users[1:]) if a != b)
