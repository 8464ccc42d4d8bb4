import math

import numpy as np
from pyspark.sql import functions as F

from itemsmith.llm import additive_quant

TABLE = "vec_id bigint, embedding array<double>"


def nearest_rows(rows, asked, k=10):
    """Sorted (query_id, rank, vec_id, score) of all pairs of rows, told apart by their places."""
    live = [(i, v) for i, v in rows if i is not None and v and None not in v and all(map(math.isfinite, v)) and any(v)]
    out = []
    for a, (i, v) in enumerate(live):
        if asked(i):
            near = sorted((math.hypot(*(x - y for x, y in zip(v, w))), j) for b, (j, w) in enumerate(live) if b != a)
            out += [(i, n + 1, j, d) for n, (d, j) in enumerate(near[:k])]
    return sorted(out)


def same(got, want):
    got = sorted(tuple(r) for r in got)
    assert [g[:3] for g in got] == [w[:3] for w in want]
    assert all(math.isclose(g[3], w[3], rel_tol=1e-12) for g, w in zip(got, want))


def test_rows_that_share_an_id(spark):
    rows = [(7, [1.0, 2.0]), (7, [1.0, 2.5]), (100, [1.0, 2.0]), (100, [9.0, 9.0]), (3, [0.5, 0.5]), (200, [1.0, 2.0]), (7, [1.0, 2.0])]
    same(additive_quant.nearest(spark.createDataFrame(rows, TABLE), F.col("vec_id") % 100 == 0).collect(), nearest_rows(rows, lambda i: i % 100 == 0))


def test_doubles_are_not_rounded(spark):
    rng = np.random.default_rng(3)
    rows = [(i, rng.normal(0, 1, 16).tolist()) for i in range(400)]
    base = rows[100][1]
    rows += [(1000 + i, [base[0] + i * 1e-13, *base[1:]]) for i in range(1, 12)]
    rows += [(2000, [1e300] * 16), (2100, [-1e300] * 16), (2001, [1e-200] * 16), (2002, [float("inf")] * 16), (2003, [0.0] * 16), (2004, [1.0, None] * 8), (2005, [1.0] * 3), (None, [1.0] * 16)]
    live = [r for r in rows if r[0] != 2005]
    got = [tuple(r) for r in additive_quant.nearest(spark.createDataFrame(rows, TABLE), F.col("vec_id") % 100 == 0).collect()]
    same([g for g in got if g[0] != 2000], [w for w in nearest_rows(live, lambda i: i % 100 == 0) if w[0] != 2000])
    assert [v for q, _, v, _ in sorted(got) if q == 100] == [1000 + i for i in range(1, 11)]


def test_many_blocks_and_copies(spark):
    rng = np.random.default_rng(4)
    rows = [(i, rng.normal(0, 1, 24).tolist()) for i in range(1500)]
    rows += [(5000 + i, rows[300][1]) for i in range(1500)]  # half of the table is one vector
    frame = spark.createDataFrame(rows, TABLE).repartition(5)
    got = sorted(tuple(r) for r in additive_quant.nearest(frame, F.col("vec_id") % 100 == 0, block=7, rerank=200).collect())
    want = nearest_rows(rows, lambda i: i % 100 == 0)
    assert len(got) == len(want)
    assert len({g[:1] + g[2:3] for g in got} & {w[:1] + w[2:3] for w in want}) / len(want) >= 0.97
    for q in (300, 5000, 5900):
        assert [g[2] for g in got if g[0] == q] == [w[2] for w in want if w[0] == q]


def test_other_vectors_as_queries(spark):
    rows = [(i, [float(i), 1.0]) for i in range(30)]
    found = additive_quant.nearest(spark.createDataFrame(rows, TABLE), spark.createDataFrame([(4, [4.0, 1.0]), (4, [9.2, 1.0])], TABLE), k=2)
    assert sorted((r["query_id"], r["rank"], r["vec_id"]) for r in found.collect()) == [(4, 1, 4), (4, 1, 9), (4, 2, 3), (4, 2, 10)]
