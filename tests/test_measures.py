import numpy as np

from itemsmith.functions import measures as m
from itemsmith.operators import kernels
from itemsmith.operators.layout import contain, pack, restore


def test_row_bytes():
    assert [m.row_bytes(n) for n in (1, 127, 128, 129, 3_196, 88_162, 100_000)] == [16, 16, 16, 32, 400, 11_024, 12_512]
    assert (m.bitmap_bytes(1_000, 100_000), m.bitmap_bytes(16_469, 88_162), m.bitmap_bytes(75, 3_196)) == (12_512_000, 181_554_256, 30_000)


def test_probe_and_loads():
    assert round(m.probe_bytes(10_000, 10_000)) == 16_796
    assert m.loads(400, 4) == 4 * m.loads(400, 16)
    assert m.lookups(128, 10) == 80


def test_threshold_is_exact():
    assert [m.support_count(f, n) for f, n in (("0.07", 100), ("0.005", 14_743), ("0.02", 720), ("0.0001", 14_743))] == [7, 74, 15, 2]
    assert m.support_count(0.07, 100) == 7
    assert m.support_count("0", 10) == 1


def test_popcounts_agree():
    table = m.popcount_table()
    assert table[448] == 3 and table.dtype == np.uint8 and table.nbytes == 65_536
    rows = np.random.default_rng(1).integers(0, 2**63, (50, 6), dtype=np.int64).view(np.uint64)
    rows[0] = np.uint64(2**64 - 1)
    want = [sum(int(w).bit_count() for w in r) for r in rows]
    assert kernels.ones_table16(rows, table).tolist() == want == kernels.ones_popcount(rows).tolist()
    assert kernels.ones_popcount(np.array([[-1]], np.int64).view(np.uint64)).tolist() == [64]


def test_containers_round_trip():
    rng = np.random.default_rng(2)
    for at in ([], [0], [127], list(range(30, 90)), sorted(rng.choice(256, 100, replace=False).tolist())):
        row = pack(np.array(at, np.int64), 4)
        for encoding in ("dense", "sparse", "auto"):
            tag, payload = contain(row, encoding)
            assert (restore(tag, payload, 4) == row).all()


def test_pairs_in_order():
    matrix = np.random.default_rng(3).integers(0, 2**62, (7, 2), dtype=np.int64).view(np.uint64)
    counts = kernels.count_pairs(matrix, kernels.counter("popcount"))
    pairs = kernels.pair_ids(np.arange(21), 7)
    assert counts.tolist() == kernels.count_itemsets(matrix, pairs, kernels.counter("table16")).tolist()
