import pytest

from itemsmith import queries
from itemsmith.operators import subtrees
from itemsmith.plans import metrics, miners
from test_miners import database, rows, want
from test_subtrees import dense, few_joins  # noqa: F401


def test_systems_mine_by_their_own_method_at_any_size(spark, monkeypatch, few_joins):  # noqa: F811
    """However many joins a level has, none of the five leaves its levels to the subtrees, and all find the same."""
    found, split = {}, metrics.timings_split
    monkeypatch.setitem(queries.DATABASES, "order_profile", lambda spark, _: database(spark, dense()))
    monkeypatch.setattr(subtrees, "itemsets", None)
    monkeypatch.setattr(metrics, "timings_split", lambda spark, runs: split(spark, {name: lambda name=name, run=run: found.setdefault(name, run()) for name, run in runs.items()}))
    times = queries.timings_split("order_profile", "0.35", spark, "").collect()
    assert sorted(r["miner"] for r in times) == ["bitmap", "scan", "tree", "tree_host", "trie"] and all(r["counting"] > 0 for r in times)
    for result in found.values():
        assert result.bits is None and rows(result) == want(dense(), 49)


@pytest.mark.parametrize("run", [miners.mine_prefix_tree, miners.mine_bitmap_itemsets])
def test_a_walk_is_timed(spark, few_joins, run, monkeypatch):  # noqa: F811
    """Its itemsets are made while they are read, and that belongs to the time."""
    made, walked = spark.sparkContext.accumulator(0), subtrees.itemsets

    def counted(*options):
        frame = walked(*options)
        return frame.mapInArrow(lambda it: (made.add(len(b)) or b for b in it), frame.schema)

    monkeypatch.setattr(subtrees, "itemsets", counted)
    split = metrics.timings_split(spark, {"walk": lambda: run(database(spark, dense()), min_count=40)}).first()
    assert made.value == len(want(dense(), 40)) and 0 < split["counting"] <= split["total"] <= split["elapsed"]
