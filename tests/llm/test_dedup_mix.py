import random

import numpy as np
import pytest
import xxhash

from itemsmith.llm import decontaminate, mixing, queries, simhash
from itemsmith.llm.components import connected_components


def reference_print(text):
    words = (text or "").encode().lower().split()
    made = [b" ".join(words[i : i + 3]) for i in range(max(1, len(words) - 2))] if words else []
    h = [xxhash.xxh64_intdigest(s, 42) for s in made]
    return sum(1 << b for b in range(64) if sum(x >> b & 1 for x in h) * 2 > len(h)) if h else 0


def reference_components(prints, radius=2):
    ids = sorted(prints)
    parent = {i: i for i in ids}

    def find(x):
        while parent[x] != x:
            x = parent[x]
        return x

    for a in ids:
        for b in ids:
            if b > a and (prints[a] ^ prints[b]).bit_count() <= radius:
                x, y = sorted((find(a), find(b)))
                parent[y] = x
    return {i: find(i) for i in ids}


def test_fingerprints_and_components(documents):
    rng = random.Random(1)
    vocabulary = [f"w{i}" for i in range(300)]
    rows = []
    for i in range(60):
        words = rng.choices(vocabulary, k=rng.choice([1, 2, 3, 40, 200]))
        rows.append((3 * i, " ".join(words)))
        changed = list(words)
        changed[rng.randrange(len(words))] = "Changed"
        rows.append((3 * i + 1, " \n".join(changed)))
        rows.append((3 * i + 2, " ".join(words).upper() if i % 2 else " ".join(words)))
    prints = {i: reference_print(t) for i, t in rows}
    want = reference_components(prints)
    found = simhash.near_duplicates(documents(rows)).collect()
    assert {r["doc_id"]: r["fp"] % (1 << 64) for r in found} == prints
    assert {r["doc_id"]: r["component_id"] for r in found} == want
    assert len(set(want.values())) < len(rows)


@pytest.mark.parametrize("bucket", [2, 8, 1024])
@pytest.mark.parametrize("parts", [(2,), (3,), (4,), (2, 3, 4)])
def test_links_lose_no_pair(spark, bucket, parts):
    """A large ball of near fingerprints, split over and over with small buckets, has the components of brute force."""
    rng = np.random.default_rng(bucket)
    centres = rng.integers(0, 2**62, 3)
    made = {0}
    for c in centres.tolist():
        for _ in range(60):
            made.add(c ^ sum(1 << int(b) for b in set(rng.choice(20, rng.integers(0, 5)).tolist())))
    made |= set(rng.integers(0, 2**62, 40).tolist())
    prints = {p: p for p in made}
    want = reference_components(prints)
    frame = spark.createDataFrame([(p,) for p in made], "fp bigint")
    labels = {r["node"]: r["component"] for r in connected_components(simhash.near_links(frame, 2, bucket, parts)).collect()}
    assert {p: labels.get(p, p) for p in made} == want


def test_allocation_is_the_cheapest():
    costs = [[0, 5, 50, 500], [0, 1, 10, 100], [0, 7, 8, 9]]
    cost, chosen = simhash.allocate(costs, 2)
    assert sum(t + 1 for t in chosen) == 3 and cost == min(a + b + c for i, a in enumerate(costs[0]) for j, b in enumerate(costs[1]) for k, c in enumerate(costs[2]) if i + j + k == 3)


def test_long_chain_component(spark):
    edges = spark.createDataFrame([(i, i + 1) for i in range(300)] + [(500, 501), (7, 7)], "x bigint, y bigint")
    found = {r["node"]: r["component"] for r in connected_components(edges).collect()}
    assert found == {i: 0 for i in range(301)} | {500: 500, 501: 500}
    assert connected_components(edges.limit(0)).collect() == []


def test_odd_rows(odd):
    found = simhash.near_duplicates(odd)
    assert found.count() == odd.count()
    by = {(r["doc_id"], r["fp"]): r["component_id"] for r in found.collect()}
    assert by[(1, 0)] == by[(2, 0)] == by[(6, 0)] == 1 and by[(4, reference_print("a b c d e f g") - (1 << 64) * (reference_print("a b c d e f g") >> 63))] == 4
    kept = simhash.deduplicate(odd)
    assert sorted(r["doc_id"] for r in kept.collect() if r["doc_id"] is not None) == [1, 3, 4] and kept.columns == odd.columns
    assert [r["text"] for r in kept.collect() if r["doc_id"] is None] == ["tail"]
    assert simhash.near_duplicates(odd.limit(0)).collect() == []


WORDS = [f"{a}{b}" for a in "bcdfghjk" for b in ("ala", "ono", "iri", "upu", "ele", "amo", "ter")]


def test_contained_items(spark, documents):
    rng = random.Random(3)
    text = lambda n: " ".join(rng.choices(WORDS, k=n))
    items = [(i, text(n)) for i, n in enumerate([3, 5, 6, 9, 14, 20, 33, 70, 130])] + [(50, None), (51, "..."), (52, None)]
    items += [(60, items[3][1].upper() + "!")]
    docs = []
    for i in range(60):
        body = text(rng.choice([5, 200, 3000]))
        if i % 2:
            words = items[rng.randrange(9)][1].split()
            for _ in range(rng.choice([0, 0, 1, 2])):
                words[rng.randrange(len(words))] = "edited"
            body = f"{body} {', '.join(words)}. {text(50)}"
        docs.append((i, body))
    docs += [(100, items[0][1]), (101, None), (102, "")]
    frame, known = documents(docs), spark.createDataFrame(items, "item_id bigint, text string")

    def made(t):
        import re

        words = re.findall(r"[^\W_]+", (t or "").lower())
        return {" ".join(words[i : i + 5]) for i in range(max(1, len(words) - 4))} if words else set()

    sets = {i: made(t) for i, t in items}
    want = {(d, i): len(made(t) & s) / len(s) for d, t in docs for i, s in sets.items() if s and len(made(t) & s) >= 0.8 * len(s)}
    found = {(r["doc_id"], r["item_id"]): r["containment"] for r in decontaminate.find_contained(frame, known).collect()}
    assert found == want and len(want) > 15
    assert decontaminate.find_contained(frame.limit(0), known).collect() == [] == decontaminate.find_contained(frame, known.limit(0)).collect()


def test_odd_documents(spark, odd):
    known = spark.createDataFrame([(1, "a b c d e f g"), (None, "ipsum dolor sit amet lorem ipsum")], "item_id bigint, text string")
    found = sorted((r["doc_id"], r["item_id"] or 0) for r in decontaminate.find_contained(odd, known).collect())
    assert found == [(3, 0), (4, 1), (5, 1)]


def reference_targets(sizes, weights=(5, 2, 1)):
    order = sorted((s for s in sizes if s is not None)) + [None] * (None in sizes)
    weight = {s: weights[i % 3] for i, s in enumerate(order)}
    budget, full = 1.5 * sum(sizes.values()), set()
    while True:
        rest, total = budget - sum(2 * sizes[s] for s in full), sum(weight[s] for s in order if s not in full)
        more = {s for s in order if s not in full and rest * weight[s] / total > 2 * sizes[s]}
        if not more:
            return {s: 2.0 * sizes[s] if s in full else rest * weight[s] / total for s in order}
        full |= more


def test_mix_reaches_its_targets(documents):
    rng = random.Random(5)
    rows = [(i, " ".join(["w"] * rng.randrange(0, 30)), rng.choice(["a"] * 6 + ["b", "c", "d", "é", "Z", None])) for i in range(3000)]
    found = mixing.mix(documents(rows)).collect()
    sizes = {}
    for _, t, s in rows:
        sizes[s] = sizes.get(s, 0) + len(t.split())
    want = reference_targets(sizes)
    assert {r["source"]: r["target"] for r in found} == pytest.approx(want)
    taken = {s: sum(r["taken"] for r in found if r["source"] == s) for s in sizes}
    assert all(abs(taken[s] - want[s]) <= 60 for s in sizes) and sum(taken.values()) <= 1.5 * sum(sizes.values())
    assert all(0 <= r["taken"] <= 2 * r["size"] and (not r["size"] or r["taken"] % r["size"] == 0) for r in found)
    assert sorted(map(tuple, mixing.mix(documents(rows[::-1])).collect()), key=str) == sorted(map(tuple, found), key=str)


def test_running_sums_do_not_depend_on_buckets(spark, documents):
    from pyspark.sql import functions as F

    rows = spark.range(500).select((F.col("id") % 3).alias("sid"), F.col("id").alias("key"), (F.col("id") % 7).alias("size")).withColumn("u", mixing.shuffle_hash(F.col("key"), 0))
    one, two = ({(r["key"]): r["upto"] for r in mixing.running(rows, "u", "size", "upto", d).collect()} for d in (0, 2))
    assert one == two


def test_mix_of_odd_rows(odd):
    assert mixing.mix(odd).count() == odd.count() and mixing.mix(odd.limit(0)).collect() == []
    assert all(r["target"] == 0 and r["taken"] == 0 for r in mixing.mix(odd.where("text is null")).collect())


@pytest.mark.parametrize("name", ["op4_decontamination", "op5_mixing", "op9_url_filter"])
def test_against_sql(same, name):
    same(queries.queries()[name], queries.oracle_sql()[name])
