"""Growth of the shapes of sessions, on a table of events."""

import datetime

from closedstream.plans import catalogue


def test_growth_follows_the_events(spark, tmp_path):
    at = datetime.datetime(2024, 1, 3)
    kinds = [(1, "view"), (1, "click"), (2, "view"), (3, "view")]
    rows = [(u, at + datetime.timedelta(minutes=i), i, k) for i, (u, k) in enumerate(kinds)]
    spark.createDataFrame(rows, "user_id long, ts timestamp_ntz, event_id long, event_type string").write.parquet(f"{tmp_path}/events.parquet")
    got = sorted(tuple(r) for r in catalogue.QUERIES["pattern_growth"](spark, str(tmp_path)).select("code", "place", "grown").collect())
    one = [("0,1", p, g) for p, gs in (("anywhere", ("0,1,1", "0,1,2")), ("right_spine", ("0,1,1", "0,1,2")), ("root", ("0,1,2",))) for g in gs]
    leaves = ("0,1,1,2", "0,1,2,1", "0,1,2,2", "0,1,2,3")
    two = [("0,1,2", "anywhere", g) for g in leaves] + [("0,1,2", "right_spine", g) for g in leaves[1:]] + [("0,1,2", "root", "0,1,2,3")]
    assert got == sorted(one + two)
