import datetime as dt

import pytest

from itemsmith.functions import builders, sqlapi
from itemsmith.operators import candidates, derived, layout, relational
from itemsmith.plans import metrics, miners
from itemsmith.streaming import streams
from tests_hand import HAND, database


@pytest.fixture(scope="module")
def found(spark):
    return miners.mine_prefix_tree(database(spark, HAND), min_count=2)


def sets(frame):
    return sorted(r["itemset"] for r in frame.collect())


def test_closed_and_maximal(found):
    # D always comes with A; ABC, ABD and ACD are the largest.
    assert sets(derived.maximal(found.frame)) == ["A|B|C", "A|B|D", "A|C|D"]
    assert sets(derived.closed(found.frame)) == sorted(["A", "B", "C", "A|B", "A|C", "A|D", "B|C", "A|B|C", "A|B|D", "A|C|D"])


def test_rules_and_dependencies(found):
    rules = {(r["antecedent"], r["consequent"]): r for r in derived.association_rules(found.frame, found.n).collect()}
    assert rules[("D", "A")]["confidence"] == 1.0 and rules[("D", "A")]["conviction"] is None and rules[("D", "A")]["lift"] == 1.5
    assert rules[("A", "D")]["confidence"] == 0.75 and rules[("A", "D")]["conviction"] == 2.0
    assert rules[("A", "D")]["leverage"] == round(3 / 6 - 4 / 6 * 3 / 6, 9)
    assert {(r["antecedent"], r["consequent"]) for r in derived.exact_dependencies(found.frame, found.n).collect()} == {("D", "A"), ("B|D", "A"), ("C|D", "A")}


def test_orders_and_differences(found):
    assert [(r["k"], r["itemsets"], r["running"]) for r in derived.level_curve(found.frame).orderBy("k").collect()] == [(1, 4, 4), (2, 6, 10), (3, 3, 13)]
    assert sets(derived.top_k(found.frame, 1)) == ["A|B", "A|B|C", "C"]
    high = miners.refine(found.frame, 3)
    assert high.count() == 8 and sets(derived.between(found.frame, high)) == sorted(set(sets(found.frame)) - set(sets(high)))
    assert derived.diff(found.frame, found.frame).count() == 0 and {r["side"] for r in derived.diff(found.frame, high).collect()} == {"left"}


def test_threshold_changes(spark):
    kept = miners.keep(database(spark, HAND), min_count=2)
    assert kept.mine(min_count=2).frame.count() == 13 and miners.lower(kept, 1).frame.count() == 17
    for count, size in ((3, 8), (4, 3), (7, 0)):
        found = miners.lower(kept, count)
        assert found.frame.count() == size and [c.frequent for c in found.counters] == [c.frequent for c in miners.mine_prefix_tree(database(spark, HAND), min_count=count).counters]
    with pytest.raises(ValueError, match="kept for 2"):
        kept.mine(min_count=1)
    kept.release()


@pytest.mark.parametrize("bits", [128, 256, 1 << 20])
def test_segments_and_order_change_nothing(spark, bits):
    data = {t: [i for n, i in enumerate("PQRST") if (t * (n + 3)) % 5 < 3] for t in range(400)}
    base = sorted(map(tuple, miners.mine_prefix_tree(database(spark, data), "0.2").frame.collect()))
    other = database(spark, dict(reversed(list(data.items())))).repartition(7)
    assert sorted(map(tuple, miners.mine_prefix_tree(other, "0.2", segment_bits=bits, pair_strategy="vertical").frame.collect())) == base
    sizes = {name: support for _, name, support in base}
    for name, support in sizes.items():  # no subset is rarer
        parts = name.split("|")
        assert all(sizes["|".join(parts[:i] + parts[i + 1 :])] >= support for i in range(len(parts)) if len(parts) > 1)


def test_sorted_run_is_the_equi_join(spark):
    level = spark.createDataFrame([([a, b, c], i) for i, (a, b, c) in enumerate([(0, 1, 2), (0, 1, 5), (0, 1, 9), (0, 2, 3), (1, 2, 3), (1, 2, 130)])], "items array<int>, row_id bigint")
    level = level.withColumn("bits", candidates.item_bits(level.items, 131))
    forms = [sorted(map(tuple, (r["items"] for r in f(level).collect()))) for f in (candidates.join_equi, candidates.join_sorted_run, candidates.join_bitmaps)]
    assert forms[0] == forms[1] == forms[2] == [(0, 1, 2, 5), (0, 1, 2, 9), (0, 1, 5, 9), (1, 2, 3, 130)]


def test_builders(spark):
    rows = spark.createDataFrame([(1, "Ab cd, AB", [0.5, -1.0, 2.0], '{"k": "x"}'), (2, "", [], None)], "id bigint, text string, v array<float>, j string")
    assert sorted(map(tuple, builders.token_items(rows, "id", "text").collect())) == [(1, "ab"), (1, "cd")]
    assert sorted(map(tuple, builders.sign_items(rows, "id", "v").collect())) == [(1, "00"), (1, "02")]
    wide = spark.createDataFrame([(1, [0.0] * 100 + [1.0] * 2)], "id bigint, v array<float>")
    assert sorted(r["item"] for r in builders.sign_items(wide, "id", "v").collect()) == ["100", "101"]
    assert builders.json_items(rows, "id", "j", "$.k").collect()[0]["item"] == "x"
    db = database(spark, HAND)
    assert {r["tid"] for r in builders.with_items(db, ["A", "D"]).collect()} == {2, 3, 5}
    assert {r["tid"] for r in builders.without_items(db, ["A"]).collect()} == {4, 6}
    assert sorted(r["tid"] for r in layout.to_long(layout.to_horizontal(db)).collect()) == sorted(r["tid"] for r in db.collect())


def test_intervals_and_as_of(spark):
    at = lambda h, m=0: dt.datetime(2024, 1, 1, h, m)
    events = spark.createDataFrame([(at(1), 1), (at(2, 59), 2), (at(3), 3), (at(9), 4)], "ts timestamp, user_id bigint")
    spans = spark.createDataFrame([(1, at(1), at(3)), (2, at(2, 30), at(9))], "span int, start timestamp, end timestamp")
    assert sorted((r["span"], r["user_id"]) for r in relational.events_in_windows(events, spans).collect()) == [(1, 1), (1, 2), (2, 2), (2, 3)]
    batches = spark.createDataFrame([(at(0),), (at(5),), (at(7),)], "batch_time timestamp")
    changes = spark.createDataFrame([(at(5), 4), (at(6), 9)], "since timestamp, min_count int")
    assert [r["min_count"] for r in relational.threshold_as_of(batches, changes).orderBy("batch_time").collect()] == [None, 4, 9]
    many = spark.range(500).selectExpr("timestamp_seconds(id * 7) as batch_time", "id as other")
    steps = spark.range(60).selectExpr("timestamp_seconds(id * 40 + 300) as since", "cast(id as int) as min_count")
    assert {r["other"]: r["min_count"] for r in relational.threshold_as_of(many, steps).collect()} == {i: None if i * 7 < 300 else min(59, (i * 7 - 300) // 40) for i in range(500)}
    assert relational.threshold_as_of(many.limit(3), steps.limit(0)).where("min_count is null").count() == 3


def test_profile_and_units(spark, found):
    row = metrics.profile(database(spark, HAND), "hand")
    assert row[:6] == ("hand", 6, 5, round(17 / 6, 9), round(17 / 30, 9), 68) and row[7] == 80
    units = {r["measure"]: r["units"] for r in metrics.work_units(spark, found, 16, 4).collect()}
    assert units["vertical_words"] == 20 and units["false_candidates"] == 1 and units["pruned_candidates"] == 1 and units["narrow_loads"] == 4 * units["wide_loads"]
    timed = metrics.repeated(lambda: found, 3)
    assert timed.spread == 0 and metrics.speedup(timed, timed) == 1.0


def test_sql_surface(spark):
    sqlapi.register(spark)
    assert [r[0] for r in spark.sql("select subset from itemset_subsets('a|b|c')").collect()] == ["b|c", "a|c", "a|b"]
    assert spark.sql("select support_count('0.07', 100), round(probe_bytes(10000, 10000)), popcount16(-1L)").first() == (7, 16796.0, 64)
    assert spark.sql("select or_bits(x) from values (1L), (6L) t(x)").first()[0] == 7


def test_late_rows(spark, tmp_path):
    """Rows behind the watermark, in the last file, are dropped by the stream and counted apart."""
    day = lambda d, h: dt.datetime(2024, 1, d, h)
    for i, rows in enumerate([[(1, day(2, 1), 7)], [(2, day(3, 1), 7), (3, day(3, 2), 8)], [(4, day(1, 1), 9), (5, day(3, 3), 7)]]):
        full = [(e, ts, u, "view", 1.0, "{}") for e, ts, u in rows]
        spark.createDataFrame(full, streams.EVENTS).coalesce(1).write.mode("append").parquet(str(tmp_path / "in"))
    counts = streams.stream_item_counts(streams.event_stream(spark, str(tmp_path / "in")), "tumbling")
    query = counts.writeStream.outputMode("append").format("memory").queryName("late_rows").option("checkpointLocation", str(tmp_path / "state")).trigger(availableNow=True).start()
    query.awaitTermination()
    made = {(r["start"], r["item"]) for r in spark.table("late_rows").collect()}
    assert (day(1, 1), "9") not in made and (day(2, 1), "7") in made
    events = spark.read.schema(streams.EVENTS).parquet(str(tmp_path / "in"))
    assert [r["late"] for r in streams.late_rows(events, "2024-01-02 00:00:00").collect()] == [1]


def test_seconds_of_a_time_split_are_plain(spark):
    db = database(spark, HAND)
    runs = {"bitmap": lambda: miners.mine_bitmap_itemsets(db, min_count=2, pair_strategy="vertical"), "tables": lambda: miners.mine_bitmap_itemsets(db, min_count=2, join="bitmap"), "tree": lambda: miners.mine_prefix_tree(db, min_count=2, pair_strategy="vertical")}
    assert all(type(v) is float for run in runs.values() for v in vars(run().timings).values())
    assert sorted(r["miner"] for r in metrics.timings_split(spark, runs).collect()) == ["bitmap", "tables", "tree"]
