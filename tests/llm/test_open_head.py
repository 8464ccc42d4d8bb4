import pytest

from itemsmith.llm import html_extract

BODY = "<h1>A title</h1><p>Some text of the page.</p>"


@pytest.mark.parametrize("start", ["<body>", "", "<body class=x><div>", "\n", "plain words first "])
def test_a_head_without_its_end_tag(start):
    head = "<html><head><meta charset=utf-8><title>T</title><style>p { }</style><script>var a = '<p>';</script>"
    texts = [b["text"] for b in html_extract.blocks(head + start + BODY)]
    assert texts[-2:] == ["A title", "Some text of the page."] and texts[:-2] == (["plain words first"] if "plain" in start else [])
    closed, opened = (html_extract.blocks(head + end + start + BODY) for end in ("</head>", ""))
    assert [b["text"] for b in closed] == [b["text"] for b in opened] and html_extract.features(closed) == html_extract.features(opened)


def test_an_open_noscript_or_template_in_an_open_head():
    assert [b["text"] for b in html_extract.blocks("<head><noscript><img src=x></noscript><template><p>not shown</p></template><body><p>Shown.</p>")] == ["Shown."]
    assert html_extract.blocks("<head><title>Only a title</title>") == []
