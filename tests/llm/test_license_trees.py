import math
import random
from collections import Counter

import pytest

from itemsmith.llm import licenses, queries

INDEX = licenses.Index()


def cosine(a, b, templates):
    """TF-IDF cosine of two texts by the plain formula, over the whole vocabulary."""
    df = Counter(w for t in templates for w in set(licenses.terms(t)))
    idf = lambda w: math.log((1 + len(templates)) / (1 + df[w])) + 1
    x, y = ({w: n * idf(w) for w, n in licenses.terms(t).items()} for t in (a, b))
    dot = sum(v * y.get(w, 0.0) for w, v in x.items())
    return dot / math.sqrt(sum(v * v for v in x.values()) * sum(v * v for v in y.values())) if x and y else 0.0


@pytest.mark.parametrize("name", licenses.WHOLE)
def test_whole_texts_name_themselves(name):
    text = f"Copyright 2021 Jane Doe and others\n\n{licenses.WHOLE[name]}\n"
    got, score, is_file = licenses.judge(text, INDEX, "p/LICENSE.md")
    assert (got, is_file) == (name, True) and score >= licenses.FILE
    plain = {n: cosine(text, t, list(licenses.WHOLE.values())) for n, t in licenses.WHOLE.items()}
    best = INDEX.whole.best(licenses.terms(text))
    assert abs(best[0] - max(plain.values())) < 1e-9 and plain[best[1]] == max(plain.values())


def test_clauses_and_other_files():
    two, three = licenses.WHOLE["BSD-2-Clause"], licenses.WHOLE["BSD-3-Clause"]
    assert licenses.judge(two, INDEX, "COPYING")[0] == "BSD-2-Clause" and licenses.judge(three, INDEX, "COPYING")[0] == "BSD-3-Clause"
    assert licenses.judge(licenses.WHOLE["MIT"], INDEX, "docs/notice_of_terms.rst")[2]  # nearly all of the file is the licence
    assert licenses.judge("word " * 500 + licenses.WHOLE["MIT"], INDEX, "src/a.py")[::2] == ("MIT", False)
    assert licenses.judge("a licence file without any licence in it " * 5, INDEX, "LICENSE")[::2] == (None, False)


def nearest(path, given):
    """The licence of the nearest directory above a path."""
    parts = path.split("/")[:-1]
    while parts:
        if "/".join(parts) in given:
            return given["/".join(parts)]
        parts.pop()
    return None


def brute_force(files):
    """(path, license, origin) of each file: its own licence, else that of its nearest ancestor directory with a licence file."""
    judged = [(p, *licenses.judge(t, INDEX, p)) for p, t in files]
    given = {}
    for path, own, score, is_file in judged:
        if path and "/" in path and is_file:
            folder = path.rsplit("/", 1)[0]
            given[folder] = min(given.get(folder, (0.0, "~")), (-score, own))
    given = {k: v[1] for k, v in given.items()}
    out = []
    for path, own, _, is_file in judged:
        up = nearest(path, given) if path and not own else None
        out.append((path or "", own or up, ("file" if is_file else "own") if own else "inherited" if up else None))
    return sorted(out, key=repr)


def test_trees_against_brute_force(spark):
    rng = random.Random(2)
    notices = [t for texts in licenses.TEMPLATES.values() for t in texts]
    files = []
    for i in range(400):
        folder = "/".join(rng.choice("abc") for _ in range(rng.randrange(0, 5)))
        kind = rng.random()
        name = rng.choice(["LICENSE", "COPYING.txt", "licence.md"]) if kind < 0.1 else f"f{i}.py"
        text = rng.choice(["x = 1", None, "", "plain words of a file", f"# {rng.choice(notices)}\nx = 2", licenses.WHOLE[rng.choice(sorted(licenses.WHOLE))], "y = 3"])
        files.append((None if kind > 0.98 else f"{folder}/{name}" if folder else name, text))
    files += [("hot/dir/x.py", "z = 1")] * 300 + [("hot/LICENSE", licenses.WHOLE["ISC"])]
    frame = spark.createDataFrame(files, "path string, text string").selectExpr("*", "'x' as holder", "1 as n")
    found = sorted(((r["path"] or "", r["license"], r["origin"]) for r in licenses.scan_licenses(frame).collect()), key=repr)
    assert found == brute_force(files)
    assert Counter(o for _, _, o in found)["inherited"] > 300


def test_the_query_inherits(spark):
    sf = "/root/testdata/sf0.01"
    found = queries.op3_license_scan(spark, sf).collect()
    texts = {r["doc_id"]: r["text"] for r in spark.read.parquet(f"{sf}/documents.parquet").collect()}
    assert sorted(((r["path"], r["license"], r["origin"]) for r in found), key=repr) == brute_force([(r["path"], texts[r["doc_id"]]) for r in found])
    kinds = Counter(r["origin"] for r in found)
    assert len(found) == len(texts) and kinds["file"] and kinds["inherited"] and kinds["own"]
