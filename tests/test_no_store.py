import pytest

from itemsmith.operators import layout, subtrees
from itemsmith.plans import miners
from test_miners import database, rows, want
from test_subtrees import dense


@pytest.mark.parametrize("run", [miners.mine_prefix_tree, miners.mine_bitmap_itemsets])
def test_no_bitmap_is_built_that_is_not_read(spark, monkeypatch, run):
    monkeypatch.setattr(subtrees, "DRIVER_JOINS", 2)
    monkeypatch.setattr(layout, "build_bitmap", None)
    assert rows(run(database(spark, dense()), min_count=40)) == want(dense(), 40)
