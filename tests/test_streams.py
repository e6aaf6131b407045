"""The standing query over many part files against plain code over the whole table."""

import datetime
import random

import pytest

from blindgraph.streaming import links

DATA = "/root/testdata/sf0.01/events.parquet"


def wanted(rows):
    """Users of consecutive purchases of an hour."""
    out, before = set(), None
    for ts, _, user in sorted(r for r in rows):
        hour = ts.replace(minute=0, second=0, microsecond=0)
        if before and before[0] == hour and before[1] != user:
            out.add((min(before[1], user), max(before[1], user)))
        before = hour, user
    return out


@pytest.mark.parametrize("files", [1, 12])
def test_links_do_not_depend_on_files(spark, tmp_path, files):
    events = spark.read.parquet(DATA)
    events.repartition(files, "event_id").write.parquet(str(tmp_path / "events.parquet"))
    got = [tuple(r) for r in links.standing_query(spark, str(tmp_path)).collect()]
    bought = events.where("event_type = 'purchase'").select("ts", "event_id", "user_id").collect()
    assert len(got) == len(set(got)) and set(got) == wanted(map(tuple, bought))


def test_a_late_purchase_parts_two(spark, tmp_path):
    """Answers follow the graph so far: the link of the first batch goes when a purchase of
    the second comes between."""
    start = datetime.datetime(2024, 5, 1, 10)
    dice = random.Random(2)
    schema = spark.read.parquet(DATA).schema
    rows = [{"event_id": k, "ts": start + datetime.timedelta(minutes=m), "user_id": u, "event_type": "purchase"} for k, (m, u) in enumerate([(0, 1), (20, 2), (10, 3)])]
    rows += [{"event_id": 100 + k, "ts": start + datetime.timedelta(days=1 + k), "user_id": dice.randrange(9), "event_type": "view"} for k in range(3)]
    path = str(tmp_path / "events.parquet")
    one = lambda part: spark.createDataFrame([[r.get(f.name) for f in schema] for r in part], schema).coalesce(1)
    one(rows[:2]).write.parquet(path)
    for r in rows[3:]:
        one([r]).write.mode("append").parquet(path)
    one(rows[2:3]).write.mode("append").parquet(path)
    seen = links.standing_query(spark, str(tmp_path), lambda g: (1, 2) in {tuple(r) for r in g.collect()})
    assert [r["hit"] for r in seen.orderBy("batch").collect()] == [True, False]
    assert {tuple(r) for r in links.standing_query(spark, str(tmp_path)).collect()} == {(1, 3), (2, 3)}
