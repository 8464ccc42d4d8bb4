import random

import pytest

from itemsmith.llm import common, url_filter


def brute(url, rules, default="allow"):
    """The verdict by trying every entry."""
    host, path = "", ""
    if url and "://" in url:
        rest = url.split("://", 1)[1]
        end = min([rest.find(c) for c in "/?#" if c in rest] or [len(rest)])
        host, tail = rest[:end].lower(), rest[end:]
        path = tail[: min([tail.find(c) for c in "?#" if c in tail] or [len(tail)])]
    fits = [(-r, len(h + p), v, h + p) for h, p, v, r in rules if (host == h or host.endswith("." + h)) and path.startswith(p)]
    best = max(fits, default=None)
    return host, path, best[3] if best and best[0] == 0 else None, best[2] if best else default


@pytest.mark.parametrize("limit", [common.BROADCAST_BYTES, 0])
def test_long_lists_against_brute_force(spark, monkeypatch, limit):
    """Entries of many shapes, some that end inside a path segment, with hits that are broadcast and hits that are not."""
    monkeypatch.setattr(common, "BROADCAST_BYTES", limit)
    rng = random.Random(1)
    name = lambda: rng.choice(["a", "b", "cc", "dd", "e-e"])
    host = lambda n: ".".join(name() for _ in range(n))
    path = lambda n: "/" + "/".join(name() for _ in range(n))
    rules = sorted({(host(rng.randrange(1, 5)), rng.choice(["", "/", path(1), path(2) + "/", path(3), "/c", "/d"]), rng.choice(["block", "allow"]), rng.randrange(2)) for _ in range(150)})
    urls = [f"http://{host(rng.randrange(1, 6))}{rng.choice(['', path(rng.randrange(0, 5)), path(2) + '?q=/x', path(1) + '#f'])}" for _ in range(600)] + [None, "none", "http:///", "x://" + "a." * 500 + "b" + "/a" * 2000]
    urls += [urls[0]] * 300 + [None] * 300
    frame = spark.createDataFrame(list(enumerate(urls)), "page_id bigint, url string").selectExpr("*", "'x' as suffix", "'y' as anchor", "1 as n", "2 as best")
    found = url_filter.filter_urls(frame, spark.createDataFrame(rules, url_filter.LIST_SCHEMA)).collect()
    assert {r["page_id"]: (r["host"], r["path"], r["rule"], r["verdict"]) for r in found} == {i: brute(u, rules) for i, u in enumerate(urls)}
    assert len(found) == len(urls) and found[0]["suffix"] == "x"
