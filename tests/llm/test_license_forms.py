import os

import pytest

from itemsmith.llm import licenses

COMMON = "/usr/share/common-licenses"
FULL = {
    "Apache-2.0": "Apache-2.0", "BSD": "BSD-3-Clause", "CC0-1.0": "CC0-1.0", "GFDL-1.2": "GFDL-1.2", "GFDL-1.3": "GFDL-1.3", "GPL-1": "GPL-1.0", "GPL-2": "GPL-2.0",
    "GPL-3": "GPL-3.0", "LGPL-2": "LGPL-2.0", "LGPL-2.1": "LGPL-2.1", "LGPL-3": "LGPL-3.0", "MPL-1.1": "MPL-1.1", "MPL-2.0": "MPL-2.0",
}
HEADER = """{c} This program is free software: you can redistribute it and/or modify
{c} it under the terms of the GNU {kind}General Public License as published by
{c} the Free Software Foundation, either version {v} of the License, or
{c} (at your option) any later version.

x = 1
"""


@pytest.mark.parametrize("name", FULL)
def test_full_texts(name):
    if not os.path.exists(f"{COMMON}/{name}"):
        pytest.skip("not on this machine")
    text = open(f"{COMMON}/{name}", encoding="utf-8", errors="replace").read()
    assert licenses.judge(text, licenses.Index(), "a/LICENSE") == (FULL[name], 1.0, True)


@pytest.mark.parametrize("c", ["#", "//", " *", ""])
@pytest.mark.parametrize(("kind", "v", "want"), [("", "3", "GPL-3.0"), ("", "2", "GPL-2.0"), ("Lesser ", "2.1", "LGPL-2.1"), ("Affero ", "3", "AGPL-3.0")])
def test_wrapped_headers(c, kind, v, want):
    assert licenses.judge(HEADER.format(c=c, kind=kind, v=v), licenses.Index(), "a/x.py")[::2] == (want, False)


def test_a_full_text_gives_its_directory_a_licence(spark):
    grant = "Copyright (c) 2020 A. B.\n\nPermission is hereby granted, free of charge, to any person obtaining a\ncopy of this software and more words that follow, to deal in it.\n" + "other words of the terms\n" * 40
    files = spark.createDataFrame([("p/LICENSE", grant), ("p/src/a.py", "x = 1"), ("q/b.py", "y = 2"), ("r/notes.txt", "a licence is a permission to use")], "path string, text string")
    found = {r["path"]: (r["license"], r["origin"]) for r in licenses.scan_licenses(files).collect()}
    assert found == {"p/LICENSE": ("MIT", "file"), "p/src/a.py": ("MIT", "inherited"), "q/b.py": (None, None), "r/notes.txt": (None, None)}
