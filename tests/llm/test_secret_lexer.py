import math
import random
import re
import time
from collections import Counter

from itemsmith.llm import secret_scan


def plain_score(value):
    """The score of a value that is held as one string."""
    if len(value) < 6 or secret_scan.PLACEHOLDER.match(value) or any(c.isspace() for c in value):
        return 0.0
    counts = Counter(value)
    entropy = -sum(n / len(value) * math.log2(n / len(value)) for n in counts.values())
    return min(len(value), 40) / 20 + entropy / 2 + sum(bool(re.search(p, value)) for p in ("[a-z]", "[A-Z]", "[0-9]", r"[^\w\s]")) / 2


def program(rng):
    """(text, spans by running it): lines that give names literals, other names and sums of them."""
    names, known, text, want = ["base", "db_password", "x", "authToken", "secret", "token_url", "salt"], {}, "", set()
    for _ in range(rng.randrange(3, 40)):
        name, parts, line = rng.choice(names), [], ""
        line = f"{rng.choice(['', '  ', '# ', '// '])}{name} {rng.choice(['=', ':', ':='])} "
        for k in range(rng.randrange(1, 4)):
            line += " + " if k else ""
            if rng.random() < 0.5 and known:
                other = rng.choice(sorted(known))
                line, parts = line + other, [*parts, known[other]]
            else:
                literal = "".join(rng.choices("abcXYZ019-_$", k=rng.randrange(1, 14)))
                at = len(text) + len(line) + 1
                line, parts = line + f'"{literal}"', [*parts, (literal, {(at, at + len(literal))})]
        value, spans = "".join(p[0] for p in parts), set().union(*(p[1] for p in parts))
        known[name] = value, spans
        strength = secret_scan.name_score(name)
        if strength >= 2 and plain_score(value) > 0 and strength + plain_score(value) >= 6.0:
            want |= spans
        text += line + rng.choice(["\n", "\n\n", " \n"])
    return text, want


def test_spans_are_those_of_running_the_text():
    rng = random.Random(4)
    found = 0
    for _ in range(400):
        text, want = program(rng)
        got = {(s, e) for _, s, e in secret_scan.lexed_spans(text)}
        assert got == want, text
        found += len(got)
    assert found > 500


def test_scores_of_ropes_are_those_of_strings():
    rng = random.Random(9)
    values = ["x" * 50, "X" * 5 + "x" * 40, "*" * 33, "<" + "a1B" * 20 + ">", "${" + "n" * 40 + "}", "your-" + "q9" * 30, "change_me", "example", "exampleexample1234", "{{abc}}", "%(name)s", "none", "a b c d e f", ""]
    for _ in range(300):
        value = rng.choice(values) if rng.random() < 0.5 else "".join(rng.choices("abcdefXYZ0189+/=_-<>", k=rng.randrange(0, 70)))
        cut = rng.randrange(len(value) + 1)
        rope = secret_scan.Value(left=secret_scan.Value(value[:cut]), right=secret_scan.Value(value[cut:]))
        assert abs(rope.measured().score() - plain_score(value)) < 1e-4, value


def test_growing_constants_take_linear_time():
    start = time.perf_counter()
    secret = 'a = "q8Wz77-Lm2Xp"\n' + "a = a + a\n" * 4000 + "token = a + a\n"
    assert secret_scan.lexed_spans(secret) == [("literal", 5, 17)]
    assert time.perf_counter() - start < 1
    start = time.perf_counter()
    many = 'token = "q8Wz77-Lm2Xp"\n' + 'token = token + "y"\n' * 20_000
    assert len(secret_scan.lexed_spans(many)) == 20_001
    other = 'a = "q8Wz77-Lm2Xp"\n' + 'a = a + "y"\n' * 100_000
    assert secret_scan.lexed_spans(other) == []
    assert time.perf_counter() - start < 6
    for text in ("a = " * 50_000, "<a>" * 50_000, "a =\n" * 50_000, "a = (\n" * 50_000, 'a = "b" +\n' * 50_000):
        secret_scan.lexed_spans(text)


def test_comments_lines_and_elements():
    text = '# db_password = "q8Wz77-Lm2Xp"\nclient_secret = (\n    "q8Wz77"\n    "-Lm2Xp"\n)\nString authToken = "Ab9"\n    + "-Lm2Xp77";\nprivate_key:\n  "Zk2-88aaQ"\n<password>Gh7-kk2LmQ</password>\npassword:\n  name: other\n'
    assert [text[s:e] for _, s, e in secret_scan.lexed_spans(text)] == ["q8Wz77-Lm2Xp", "q8Wz77", "-Lm2Xp", "Ab9", "-Lm2Xp77", "Zk2-88aaQ", "Gh7-kk2LmQ"]
