import random

import pytest

SCHEMA = "doc_id long, text string, lang string, source string, n_chars long, row long, fp string, kind int, part string, size string, copies int"


def word(r):
    return "".join(r.choice("aeioubcdfgmnrst") for _ in range(r.randint(2, 7)))


def sentences(r, n):
    return " ".join(" ".join(word(r) for _ in range(r.randint(4, 12))).capitalize() + r.choice(".!?") for _ in range(n))


def corpus(seed=1, n=60):
    """Texts with copies, near copies, shared passages, junk, secrets and personal data; then null and
    empty texts, repeated rows, a null id, an id with two texts, and a very long text."""
    r = random.Random(seed)
    base = [sentences(r, r.randint(1, 12)) for _ in range(n)]
    passage = sentences(r, 8)
    out = []
    for i, t in enumerate(base):
        if i % 7 == 0:
            t = t + "\n" + passage + "\n" + sentences(r, 2)
        if i % 9 == 0:
            t = t.replace(" ", "  ", 1) + f"\nmail {word(r)}@{word(r)}.example.org or +1 (555) 010-{r.randint(1000, 9999)} at 10.0.{r.randint(0, 400)}.7, card 4111 1111 1111 1111"
        if i % 11 == 0:
            t += f"\napi_key = '{''.join(r.choice('abcdefGHIJKL0123456789') for _ in range(30))}' AKIA{'Q' * 16} {'deadbeef' * 3}"
        if i % 13 == 0:
            t = "\n".join(["same line here"] * 4 + [t] + ["### *** $$$"] * 3)
        out.append(t)
    out += out[:6]  # exact copies
    out += [t.replace(t.split(" ")[1], "changed", 1) for t in out[6:12]]  # near copies
    out += ["naïve café ÜBER straße 😀 " * 8, " \n\t ", "ab", "x" * 49, "y" * 50, "y" * 50, "y" * 120]
    rows = [(i, t) for i, t in enumerate(out)]
    rows += [(900, None), (901, ""), (5, out[5]), (7, "another text under the same id, quite short but long enough to be fifty bytes"), (None, out[3]), (None, None), (None, sentences(r, 3))]
    rows += [(902, " ".join(word(r) for _ in range(30_000)))]
    langs = ["en", "fr", None]
    return [(d, t, langs[j % 3], None if j % 17 == 0 else f"s{j % 4}", 0, 1, "clash", 2, "p", "q", 3) for j, (d, t) in enumerate(rows)]


@pytest.fixture(scope="session")
def rows():
    return corpus()


@pytest.fixture(scope="session")
def docs(spark, rows):
    return spark.createDataFrame(rows, SCHEMA).repartition(5)


@pytest.fixture(scope="session")
def empty(spark):
    return spark.createDataFrame([], SCHEMA)
