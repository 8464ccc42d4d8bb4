import numpy as np
import pytest
from pyspark.sql import functions as F

from itemsmith.llm import additive_quant, html_extract, licenses, queries, toxicity, url_filter


def brute(vectors, k=10, ask=lambda i: i % 100 == 0):
    ids = np.array(sorted(vectors))
    x = np.array([vectors[i] for i in ids], np.float32).astype(np.float64)
    found = {}
    for q in ids[[ask(i) for i in ids]]:
        d = np.sqrt(((x - np.float64(np.float32(vectors[q]))) ** 2).sum(1))
        order = np.lexsort((ids, d))
        found[int(q)] = [(int(ids[i]), float(d[i])) for i in order if ids[i] != q][:k]
    return found


def test_neighbours(spark):
    rng = np.random.default_rng(1)
    vectors = {i: rng.normal(0, 1, 32).tolist() for i in range(3000)}
    for i in range(500, 560):
        vectors[i] = vectors[500]  # copies: ties go to the smaller id
    rows = [(i, v) for i, v in vectors.items()] + [(5000, None), (5100, [0.0] * 32), (5200, [float("nan")] * 32), (None, [1.0] * 32), (5300, [1.0, None] + [2.0] * 30)]
    frame = spark.createDataFrame(rows, "vec_id bigint, embedding array<float>").selectExpr("*", "'x' as id", "1 as v", "2 as rank")
    found = {}
    for r in additive_quant.nearest(frame, F.col("vec_id") % 100 == 0, rerank=100).collect():
        found.setdefault(r["query_id"], []).append((r["rank"], r["vec_id"], r["score"]))
    want = brute(vectors)
    assert set(found) == set(want)
    hits = sum(len({v for _, v, _ in found[q]} & {v for v, _ in want[q]}) for q in want)
    assert hits / (10 * len(want)) >= 0.9
    assert [(v, s) for _, v, s in sorted(found[500])] == [(i, 0.0) for i in range(501, 511)]
    for q, rows in found.items():
        assert [r for r, _, _ in sorted(rows)] == list(range(1, 11))
        for _, v, s in rows:
            assert s == pytest.approx(np.sqrt(((np.float64(np.float32(vectors[q])) - np.float64(np.float32(vectors[v]))) ** 2).sum()))


def test_few_vectors(spark):
    frame = spark.createDataFrame([(0, [1.0, 0.0]), (1, [0.0, 1.0]), (2, [1.0, 0.0])], "vec_id bigint, embedding array<float>")
    assert [(r["rank"], r["vec_id"]) for r in additive_quant.nearest(frame, F.col("vec_id") == 0).orderBy("rank").collect()] == [(1, 2), (2, 1)]
    assert additive_quant.nearest(frame.limit(0), F.col("vec_id") == 0).collect() == []


def test_beam_search_is_no_worse_than_greedy():
    rng = np.random.default_rng(2)
    x, books = rng.normal(0, 1, (200, 8)), rng.normal(0, 0.5, (4, 16, 8))
    error = [((x - additive_quant.reconstruct(additive_quant.encode(x, books, b), books)) ** 2).sum() for b in (1, 8)]
    assert error[1] <= error[0]


ORDINARY = [f"{a}{b}{c}" for a in "tklmnrs" for b in ("aro", "eni", "ulo", "ita", "ose") for c in ("n", "th", "lia", "dor", "ming")]
TOXIC = ["scumbag", "worthless", "vileness", "idiotic", "disgusting"]


def toxic_rows(n, seed):
    rng = np.random.default_rng(seed)
    rows = []
    for i in range(n):
        words = rng.choice(ORDINARY, rng.integers(20, 300)).tolist()
        bad = i % 4 == 0
        if bad:
            for _ in range(max(2, len(words) // 12)):
                words[rng.integers(len(words))] = str(rng.choice(TOXIC))
        rows.append((i, " ".join(words), int(bad)))
    return rows


def test_toxicity_on_held_out_documents(spark, documents):
    rows = toxic_rows(700, 3)
    labels = spark.createDataFrame([(i, y) for i, _, y in rows[:500]] + [(None, 1), (9999, None)], "doc_id bigint, toxic int")
    docs = documents([(i, t) for i, t, _ in rows] + [(None, None), (7000, "")])
    model = toxicity.fit_on(docs, labels)
    scores = {r["doc_id"]: r["score"] for r in toxicity.score_documents(docs, model).collect()}
    right = [(scores[i] >= 0.5) == bool(y) for i, _, y in rows[500:]]
    assert np.mean(right) > 0.95 and all(0 <= s <= 1 for s in scores.values()) and len(scores) == 702 and scores[7000] < 0.5
    kept = {r["doc_id"] for r in toxicity.keep_ordinary(docs, model).collect()}
    assert kept == {i for i, s in scores.items() if s < 0.5}


def test_toxicity_without_labels(spark, odd):
    none = spark.createDataFrame([], "doc_id bigint, toxic int")
    assert toxicity.fit_on(odd, none) is None
    assert {r["score"] for r in toxicity.score_documents(odd, None).collect()} == {0.0} and toxicity.keep_ordinary(odd, None).count() == odd.count()
    model = toxicity.fit([t for _, t, _ in toxic_rows(80, 1)], [y for _, _, y in toxic_rows(80, 1)], 0.25)
    assert toxicity.score_documents(odd, model).count() == odd.count() and toxicity.score_documents(odd.limit(0), model).collect() == []


PAGE = """<!DOCTYPE html><html><head><title>No</title><style>p{}</style><script>var a = "<p>no</p>";</script></head><body>
<div class="cookie-bar">We use cookies.</div><header><a href="/">Site</a></header><nav><ul><li><a href=a>One</a><li><a href=b>Two</a></ul></nav>
<main><article><h1>The &amp; title</h1><p>First   paragraph,
with <b>bold</b> text &copy; here.<p>Second one<br>goes on.<div class="advert">Buy now!</div><ul><li>Point one.<li>Point two.</ul>
<form><label>Name</label><input><button>Send</button></form></article><section id="comments"><div class="comment"><p>Great article, thank you so much for it.</p></div></section></main>
<aside class="sidebar">See also</aside><footer>&copy; 2020 Site</footer></body></html>"""


def test_main_text():
    assert html_extract.main_text(PAGE, *html_extract.train()) == "The & title\nFirst paragraph, with bold text © here.\nSecond one goes on.\nPoint one.\nPoint two."


def test_extraction_is_accurate_on_new_pages():
    weights, trans = html_extract.train()
    rng, right, total = np.random.default_rng(321), 0, 0
    for _ in range(60):
        found = html_extract.blocks(html_extract.labelled_page(rng))
        gold = [int("\ue000" in b["text"]) for b in found]
        for b in found:
            b["text"] = b["text"].replace("\ue000", "") or " "
        made = html_extract.path_scores(np.array([weights[f].sum(0) for f in html_extract.features(found)]), trans)
        right, total = right + sum(a == b for a, b in zip(made, gold)), total + len(gold)
    assert right / total > 0.97


def test_odd_pages(spark):
    rows = [(1, None, None), (2, "u", ""), (3, "u", "<"), (4, "u", "plain"), (5, "u", "<p>open <b>x" + "<div>" * 2000 + "deep"), (5, "u", "</p></div>&#0;&bogus;"), (None, None, "<script>"), (6, "u", "<article><p>" + "word " * 50_000 + "</p></article>")]
    frame = spark.createDataFrame(rows, "page_id bigint, url string, html string").selectExpr("*", "'x' as text", "'y' as key")
    found = html_extract.extract(frame)
    rows = {r["page_id"]: r for r in found.collect()}
    assert found.count() == 8 and rows[1]["text"] == "" and rows[6]["text"] == ("word " * 50_000).strip() and rows[6]["key"] == "y"
    assert html_extract.extract(frame.limit(0)).collect() == []


def test_licenses_are_inherited(spark):
    notice = "Licensed under the Apache License, Version 2.0."
    rows = [
        ("r/LICENSE", "The MIT License\n\nPermission is hereby granted free of charge to any person obtaining a copy of this software"), ("r/a.py", "x = 1"), ("r/s/b.py", "# " + notice + "\nx = 1"),
        ("r/s/t/c.py", "y"), ("r/s/u/COPYING", "GNU GENERAL PUBLIC LICENSE Version 3"), ("r/s/u/v/d.py", None), ("q/e.py", ""), (None, notice), ("top.py", "z"), ("r/a.py", "x = 1"),
        ("w/f.txt", "word " * 30_000 + "\n" + notice + "\n" + "tail " * 30_000), ("w/g.txt", "released by the public in version two"),
    ]
    frame = spark.createDataFrame(rows, "path string, text string").selectExpr("*", "'x' as is_file", "'z' as asked", "1 as score")
    found = sorted((r["path"] or "", r["license"], r["origin"]) for r in licenses.scan_licenses(frame).collect())
    assert found == sorted([
        ("r/LICENSE", "MIT", "file"), ("r/a.py", "MIT", "inherited"), ("r/a.py", "MIT", "inherited"), ("r/s/b.py", "Apache-2.0", "own"), ("r/s/t/c.py", "MIT", "inherited"),
        ("r/s/u/COPYING", "GPL-3.0", "file"), ("r/s/u/v/d.py", "GPL-3.0", "inherited"), ("q/e.py", None, None), ("", "Apache-2.0", "file"), ("top.py", None, None),
        ("w/f.txt", "Apache-2.0", "own"), ("w/g.txt", None, None)], key=lambda x: (x[0],))
    assert licenses.scan_licenses(frame.limit(0)).collect() == []


def test_skipped_units_could_not_reach_the_threshold():
    """Any text without a telling term is below the threshold against every template."""
    index = licenses.Index()
    for name, texts in licenses.TEMPLATES.items():
        for t in texts:
            rest = index.telling.sub(" ", t)
            assert index.best(licenses.terms(rest))[0] < licenses.UNIT or not licenses.terms(rest), (name, t)
            assert licenses.judge(f"foo.\n{t}\nbar baz", index)[0] == name


def test_url_rules(spark):
    urls = ["http://A.Net/x", "http://a.net", "https://www.example.net/en/5?x#y", "http://example.net/de/", "http://example.com/de/1", "http://notexample.com/de/1", "ftp://x.example.com/de", "http://b.org/fr/", "http://b.org/", None, "no scheme", "://", "http://net/", "HTTP://X.NET:80/", "http://e.com/a://b.net/", "http://bad.org/fr/1", "http://bad.org/x", "http://" + "a." * 3000 + "net/" + "p" * 9000]
    listed = spark.createDataFrame([(h, p, v, 0) for h, p, v in queries.URL_RULES] + [("bad.org", "/", "block", 1)], url_filter.LIST_SCHEMA)
    frame = spark.createDataFrame([(i, u) for i, u in enumerate([*urls, *urls])], "page_id bigint, url string").selectExpr("*", "'x' as key", "'y' as verdict", "1 as block")
    found = {r["page_id"]: (r["host"], r["path"], r["rule"], r["verdict"]) for r in url_filter.filter_urls(frame, listed).collect()}

    def want(url):
        host, path = "", ""
        if url and "://" in url:
            rest = url.split("://", 1)[1]
            cut = min([rest.find(c) for c in "/?#" if c in rest] or [len(rest)])
            host, tail = rest[:cut].lower(), rest[cut:]
            path = tail[: min([tail.find(c) for c in "?#" if c in tail] or [len(tail)])]
        fits = [(len(h + p), h + p, v) for h, p, v in queries.URL_RULES if (host == h or host.endswith("." + h)) and path.startswith(p)]
        if fits:
            return host, path, max(fits)[1], max(fits)[2]
        return host, path, None, "block" if (host == "bad.org" or host.endswith(".bad.org")) and path.startswith("/") else "allow"

    assert found == {i: want(u) for i, u in enumerate([*urls, *urls])}
    assert url_filter.filter_urls(frame.limit(0), listed).collect() == []
    assert {r["verdict"] for r in url_filter.filter_urls(frame, listed.limit(0)).collect()} == {"allow"}


def test_bloom_filter_never_loses_a_key(spark):
    keys = spark.range(5000).selectExpr("concat('k', id) as key")
    blocks = 256
    filters = url_filter.bloom_filter(keys, blocks)
    assert url_filter.passes(keys, filters, blocks).count() == 5000
    assert url_filter.passes(spark.range(5000).selectExpr("concat('other', id) as key"), filters, blocks).count() < 500
