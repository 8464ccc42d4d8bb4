import random
import re

import corpus_pipeline
from itemsmith.llm import pii, toxicity
from itemsmith.llm.queries import held_out
from test_near_text import edited_texts, shingles

SF = "/root/testdata/sf0.01"


def run_stages(spark, docs, sf_dir, folder):
    """{stage: (rows before, rows after)}, each written and read again."""
    out = {}
    for name, stage in corpus_pipeline.STAGES:
        before = docs
        stage(spark, docs, sf_dir).write.parquet(str(folder / name))
        docs = spark.read.parquet(str(folder / name))
        assert docs.columns == [*before.columns, *["copies"] * (name == "mixing")]
        out[name] = before.collect(), docs.collect()
    return out


def brute_near(rows):
    """The rows that stay: (id, text) of the first row of each group of texts with a similarity of 0.8 or more."""
    sets = sorted({frozenset(shingles(r["text"])) for r in rows}, key=lambda s: (len(s), sorted(s)))
    group = list(range(len(sets)))
    for i, a in enumerate(sets):
        for j in range(i):
            if a and 5 * len(a & sets[j]) >= 4 * len(a | sets[j]):
                old, new = group[i], group[j]
                group = [new if g == old else g for g in group]
    of = {s: group[i] for i, s in enumerate(sets)}
    first = {}
    for r in rows:
        g, order = of[frozenset(shingles(r["text"]))], (r["doc_id"] is None, r["doc_id"] or 0)
        first.setdefault(g, []).append((order, r["text"]))
    return [(r["doc_id"], r["text"]) for r in rows], {g: (min(o for o, _ in x), {t for o, t in x if o == min(p for p, _ in x)}) for g, x in first.items()}, of


def check_near(before, after):
    _, first, of = brute_near(before)
    kept = {}
    for r in after:
        kept.setdefault(of[frozenset(shingles(r["text"]))], []).append(r)
    assert set(kept) == set(first) and all(len(x) == 1 for x in kept.values())
    for g, (r,) in kept.items():
        order, texts = first[g]
        assert (r["doc_id"] is None, r["doc_id"] or 0) == order and r["text"] in texts


def items_in(text, items):
    """Whether the text holds 0.8 of the five-word shingles of an item."""
    def made(t):
        words = re.findall(r"[^\W_]+", (t or "").lower())
        return {tuple(words[i : i + 5]) for i in range(max(1, len(words) - 4))} if words else set()

    own = made(text)
    return any(i and 5 * len(made(x) & own) >= 4 * len(i) for x in items if (i := made(x)))


def check_contaminated(before, after, items):
    assert sorted(map(repr, after)) == sorted(repr(r) for r in before if not items_in(r["text"], items))


def check_mixed(before, after):
    """Copies are 1 or 2, a row is told by id, source and text, and each source's words come near its target."""
    size = lambda r: len(re.findall(r"[^\x20\x09-\x0D]+", r["text"] or ""))
    sources = sorted({r["source"] for r in before}, key=lambda s: (s is None, s or ""))
    have = {s: sum(size(r) for r in before if r["source"] == s) for s in sources}
    weight, budget, full = {s: (5, 2, 1)[k % 3] for k, s in enumerate(sources)}, 1.5 * sum(have.values()), set()
    while True:
        rest = budget - sum(2 * have[s] for s in full)
        level = {s: 2 * have[s] if s in full else rest * weight[s] / sum(weight[x] for x in sources if x not in full) for s in sources}
        more = {s for s in sources if level[s] > 2 * have[s]}
        if not more:
            break
        full |= more
    keys = {(r["doc_id"], r["source"], r["text"]) for r in before}
    for s in sources:
        taken, largest = sum(size(r) * r["copies"] for r in after if r["source"] == s), max((size(r) for r in before), default=0)
        assert abs(taken - level[s]) <= 4 * largest, (s, taken, level[s])
    decided = {}
    for r in after:
        key = r["doc_id"], r["source"], r["text"]
        assert key in keys and r["copies"] in (1, 2) and decided.setdefault(key, r["copies"]) == r["copies"] and size(r)


def test_stages_against_brute_force(spark, tmp_path):
    docs, items = spark.read.parquet(f"{SF}/documents.parquet"), [r["text"] for r in spark.read.parquet(f"{SF}/benchmark.parquet").collect()]
    stages = run_stages(spark, docs, SF, tmp_path)
    model = toxicity.fit_on(docs, spark.read.parquet(f"{SF}/labels.parquet").where(~held_out("doc_id")))
    scores = {r["doc_id"]: r["score"] for r in toxicity.score_documents(docs, model).collect()}
    assert {r["doc_id"] for r in stages["toxicity"][1]} == {i for i, s in scores.items() if s < 0.5}
    check_near(*stages["near_duplicates"])
    check_contaminated(*stages["decontamination"], items)
    before, after = stages["pii"]
    assert sorted(r["doc_id"] for r in before) == sorted(r["doc_id"] for r in after)
    assert not any(pii.base_spans(r["text"]) for r in after)
    check_mixed(*stages["mixing"])


def test_stages_with_null_and_shared_ids(spark, documents, tmp_path):
    """Rows that share an id or have none, repeated rows, long and empty texts and clashing names, through every stage."""
    rng, texts = random.Random(6), [t for _, t in edited_texts()]
    item = "the quick brown fox jumps over the lazy dog while seven grey cats watch from the old wall".split()
    rows = [(rng.choice([None, None, 1, 2, 3, *range(10, 60)]), t, rng.choice([None, "a", "b", "c"])) for t in texts for _ in range(rng.choice([1, 1, 2]))]
    rows += [(None, "lead " + " ".join(item) + " tail"), (5, "other words " + " ".join(item) + " end"), (5, "clean text that shares the number five with a leak"), (7, "mail bob.smith@mail.example.com now"), (7, None), (None, None), (8, "")]
    rows += [(9, "the same row " * 30, "a")] * 4 + [(None, "nobody has this row " * 20, "b")] * 3 + [(70, "lorem ipsum dolor " * 40_000, "c"), (71, " ".join(item).upper(), None)]
    (tmp_path / "sf").mkdir()
    spark.createDataFrame([(1, " ".join(item)), (2, None)], "item_id bigint, text string").write.parquet(str(tmp_path / "sf" / "benchmark.parquet"))
    spark.createDataFrame([(1, 1, 0), (None, 0, 1)], "doc_id bigint, quality int, toxic int").write.parquet(str(tmp_path / "sf" / "labels.parquet"))
    docs = documents(rows).withColumnRenamed("is_file", "copies_of")
    stages = run_stages(spark, docs, str(tmp_path / "sf"), tmp_path)
    assert len(stages["toxicity"][1]) == len(rows)  # labels of one class teach nothing
    check_near(*stages["near_duplicates"])
    check_contaminated(*stages["decontamination"], [" ".join(item)])
    kept = [(r["doc_id"], r["text"]) for r in stages["decontamination"][1]]
    assert (5, "clean text that shares the number five with a leak") in kept and not any("quick brown" in (t or "") for _, t in kept)
    assert (7, "mail [email] now") in [(r["doc_id"], r["text"]) for r in stages["pii"][1]]
    check_mixed(*stages["mixing"])


def test_stages_on_empty_tables(spark, documents, tmp_path):
    (tmp_path / "sf").mkdir()
    for name in ("benchmark", "labels"):
        spark.read.parquet(f"{SF}/{name}.parquet").limit(0).write.parquet(str(tmp_path / "sf" / f"{name}.parquet"))
    stages = run_stages(spark, documents([]), str(tmp_path / "sf"), tmp_path)
    assert all(after == [] for _, after in stages.values())
    some = documents([(1, "one two three four five six"), (None, None)])
    assert corpus_pipeline.drop_contaminated(spark, some, str(tmp_path / "sf")).count() == 2
