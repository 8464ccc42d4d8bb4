import pytest

from itemsmith import queries
from itemsmith.plans import miners
from itemsmith.sources.files import read_item_lists, write_item_lists
from itemsmith.sources.transactions import DATABASES

#: Joined, candidates and frequent by level.
LEVELS = {
    "order_profile": [(35, 35, 35), (595, 595, 526), (5572, 4433, 1908), (9679, 3063, 1124), (3759, 0, 0)],
    "customer_part_names": [(64, 64, 64), (2016, 2016, 2016), (41664, 41664, 23746), (264235, 198020, 1246), (974, 341, 0)],
    "order_parts": [(2000, 2000, 2000), (1999000, 1999000, 3445), (4565, 61, 12), (0, 0, 0)],
}
CHECKED = [
    "frequent_items__order_brands", "horizontal__order_brands", "vertical__order_brands", "bitmap_row_ones__order_parts", "builtin_bitmap_ones__order_brands", "popcount_table",
    "pair_supports__order_parts", "prefix_join_equi_k3__order_profile", "prefix_join_bitmap_k3__order_profile", "prefix_join_sorted_run_k3__order_profile",
    "pruned_semi_join_k3__order_profile", "pruned_binary_search_k3__order_profile", "mine_tree__customer_part_names", "mine_bitmap__order_profile", "mine_hscan__order_profile",
    "mine_fpgrowth__order_brands", "mine_tree__doc_words", "mine_tree__hour_users", "mine_tree__customer_parts", "layout_profile__all", "probe_cost", "closed__order_profile",
    "maximal__order_profile", "rules__order_profile", "topk__order_profile", "curve__order_profile", "cube_crosscheck", "rollup_supports", "interval_join__events",
    "as_of_threshold__events", "sql_functions__order_profile", "stream_tumbling", "stream_session", "stream_hour_users", "stream_heavy_users", "sweep__order_profile",
]


@pytest.mark.parametrize("name", CHECKED)
def test_against_sql(same, name):
    same(queries.queries()[name], queries.oracle_sql()[name])


@pytest.mark.parametrize("db", LEVELS)
def test_level_sizes(spark, db):
    found = miners.mine_prefix_tree(DATABASES[db](spark, "/root/testdata/sf0.01"), queries.SUPPORT[db])
    assert [(c.joined, c.candidates, c.frequent) for c in found.counters] == LEVELS[db]


def test_item_list_files(spark, tmp_path):
    lists = spark.createDataFrame([(1, ["a", "b"]), (2, ["c"])], "tid bigint, items array<string>")
    write_item_lists(lists, str(tmp_path / "lists"))
    assert sorted(r["items"] for r in read_item_lists(spark, str(tmp_path / "lists")).collect()) == [["a", "b"], ["c"]]


def test_filters_reach_the_scan(spark):
    plan = DATABASES["order_parts"](spark, "/root/testdata/sf0.01")._jdf.queryExecution().toString()
    assert "ReadSchema: struct<l_orderkey:bigint,l_partkey:bigint>" in plan


@pytest.mark.parametrize("name", ["popcount_table", "probe_cost"])
def test_measures_read_a_table(spark, tmp_path, name):
    """Other lines, other words and sizes."""
    lines = spark.sql("select 65536 * id + id % 3 as l_orderkey, id % 5 as l_suppkey, id as l_partkey, cast(id % 2 as int) as l_linenumber from range(1, 41)")
    lines.write.parquet(str(tmp_path / "lineitem.parquet"))
    found = queries.queries()[name](spark, str(tmp_path))
    if name == "probe_cost":
        assert sorted(map(tuple, found.collect())) == [(5, 20, 37), (5, 20, 37)]
    else:
        words = {r["value"]: (r["ones"], r["words"]) for r in found.collect()}
        assert words[0] == (0, 93) and words[7] == (3, 1) and words[1] == (1, 15) and sum(n for _, n in words.values()) == 160
