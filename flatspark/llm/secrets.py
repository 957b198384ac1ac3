"""Secret scans: sliding-window Shannon entropy over candidate strings, beside plain patterns."""

from __future__ import annotations

import re
from bisect import bisect_right
from collections.abc import Iterator
from dataclasses import dataclass
from math import log2

import pyarrow as pa
from pyspark.sql import DataFrame

#: Fixed patterns; letters of the assignment's names match in either case.
ASSIGN = re.compile(r"""(password|passwd|secret|token|api_?key)["']?\x20*[:=]\x20*["']?([A-Za-z0-9+/_.=-]+)""", re.ASCII | re.IGNORECASE)
#: The minimum lengths stand in the patterns: a run's first match is its longest, so that the
#: shorter ones need not be found and dropped.
ACCESS = re.compile(r"AKIA[A-Z0-9]{14,}")
HEX = re.compile(r"[0-9a-f]{16,}")
ASSIGN_LEAST = 12
#: What the allow-list looks at as a whole.
WIDE = re.compile(r"[A-Za-z0-9+/_=:-]+")
KINDS = ("assign", "access", "hex", "entropy")


@dataclass(frozen=True)
class CharClass:
    """Strings made of `alphabet` only; a window of `window` characters is suspicious from `bits`
    of entropy on, if it has characters of at least `mixed` of digits, lower case and upper case."""

    name: str
    alphabet: str
    window: int
    bits: float
    mixed: int


#: Each judges the runs of its own alphabet, so that a value of a narrow class is found beside others.
CLASSES = (
    CharClass("lower hex", "0-9a-f", 20, 3.0, 2),
    CharClass("upper hex", "0-9A-F", 20, 3.0, 2),
    CharClass("lower", "0-9a-z", 20, 3.6, 2),
    CharClass("upper", "0-9A-Z", 20, 3.6, 2),
    CharClass("alnum", "0-9A-Za-z", 20, 3.7, 3),
    CharClass("base64", "0-9A-Za-z+/=_-", 24, 4.0, 3),
)
#: Runs of letters and digits that hold one of these are placeholders or alphabets.
ALLOW_PARTS = r"(?i:example|placeholder|changeme|xxxx|dummy|sample)|0123456789|abcdefghij|ABCDEFGHIJ"
#: Harmless by shape: identifiers, digests with a stated name, and paths of words and numbers.
ALLOW_SHAPES = (
    r"(?<![0-9a-fA-F])[0-9a-fA-F]{8}(?:-[0-9a-fA-F]{4}){3}-[0-9a-fA-F]{12}(?![0-9a-fA-F])",
    r"(?i:sha(?:1|256|384|512)|md5)[-:][A-Za-z0-9+/]++=*+",
    r"(?<![A-Za-z0-9])(?:[A-Z]?[a-z]++|[A-Z]++|[0-9]++)?+(?:/(?:[A-Z]?[a-z]++|[A-Z]++|[0-9]++)(?:[_-](?:[A-Z]?[a-z]++|[A-Z]++|[0-9]++))*+){3,}+",
)
PART = re.compile("[A-Za-z0-9]+")


def entropy_windows(text: str, c: CharClass, harmless: list[tuple[int, int]] = ()) -> list[tuple[int, int]]:
    """Merged spans of the windows that are suspicious to class c and don't lie inside a harmless span
    (these are sorted and apart).

    One pass: with counts n of a window of w characters the entropy is log2(w) - S/w, where
    S = sum of n*log2(n); sliding by one changes two counts, so S is updated, not summed anew.
    """
    w, size = c.window, len(text)
    if size < w:
        return []
    term = [0.0, 0.0] + [n * log2(n) for n in range(2, w + 2)]  # one more while a window slides
    most = (log2(w) - c.bits) * w + 1e-9
    count: dict[str, int] = {}
    kinds = [0, 0, 0, 0]
    s, out, at = 0.0, [], 0
    for i, ch in enumerate(text):
        n = count.get(ch, 0)
        s += term[n + 1] - term[n]
        count[ch] = n + 1
        kinds[0 if ch.isdigit() else 1 if ch.islower() else 2 if ch.isupper() else 3] += 1
        if i >= w:
            n = count[old := text[i - w]]
            s += term[n - 1] - term[n]
            count[old] = n - 1
            kinds[0 if old.isdigit() else 1 if old.islower() else 2 if old.isupper() else 3] -= 1
        if i >= w - 1 and s <= most and (kinds[0] > 0) + (kinds[1] > 0) + (kinds[2] > 0) >= c.mixed:
            a = i - w + 1
            while at < len(harmless) and harmless[at][1] <= i:
                at += 1
            if at < len(harmless) and harmless[at][0] <= a:
                continue
            if out and a <= out[-1][1]:
                out[-1][1] = i + 1
            else:
                out.append([a, i + 1])
    return [(a, b) for a, b in out]


def merged(spans: list[tuple[int, int]]) -> list[tuple[int, int]]:
    """The union of spans, as sorted spans that don't touch."""
    out: list[list[int]] = []
    for a, b in sorted(spans):
        if out and a <= out[-1][1]:
            out[-1][1] = max(out[-1][1], b)
        else:
            out.append([a, b])
    return [(a, b) for a, b in out]


class Scanner:
    """Finds the spans (start, kind, end) of a text, in code points."""

    def __init__(self, classes: tuple[CharClass, ...] = CLASSES, allow_parts: str = ALLOW_PARTS, allow_shapes: tuple[str, ...] = ALLOW_SHAPES):
        self.classes = [(c, re.compile(f"[{c.alphabet}]{{{c.window},}}")) for c in classes]
        self.parts = re.compile(allow_parts)
        self.shapes = [re.compile(a) for a in allow_shapes]

    def base(self, text: str) -> list[tuple[int, int, int]]:
        out = [(m.start(), 0, m.end()) for m in ASSIGN.finditer(text) if m.end(2) - m.start(2) >= ASSIGN_LEAST]
        out += [(m.start(), 1, m.end()) for m in ACCESS.finditer(text)]
        out += [(m.start(), 2, m.end()) for m in HEX.finditer(text)]
        return sorted(out)

    def harmless(self, text: str) -> list[tuple[int, int]]:
        """What the allow-list covers of a text."""
        out = [m.span() for m in PART.finditer(text) if self.parts.search(m.group())]
        return merged(out + [m.span() for a in self.shapes for m in a.finditer(text)])

    def entropic(self, text: str) -> list[tuple[int, int, int]]:
        """Spans of suspicious windows; of all classes together, merged where they meet."""
        runs = [(c, m.start(), m.group()) for c, r in self.classes for m in r.finditer(text)]
        if not runs:
            return []
        # what surrounds a run decides whether it is a path or a digest with a name
        wide = [(m.start(), self.harmless(m.group())) for m in WIDE.finditer(text)]
        starts = [a for a, _ in wide]
        out = []
        for c, at, run in runs:
            a, allowed = wide[bisect_right(starts, at) - 1]
            own = [(max(0, x + a - at), min(len(run), y + a - at)) for x, y in allowed if x + a < at + len(run) and y + a > at]
            out += [(at + x, at + y) for x, y in entropy_windows(run, c, own)]
        return [(a, 3, b) for a, b in merged(out)]

    def scan(self, text: str) -> tuple[list[tuple[int, int, int]], list[tuple[int, int, int]]]:
        """(base spans, all spans), each sorted by start, then kind as listed. The method's spans may
        lie inside a base span, as the value does in an assignment; those equal to one are left out."""
        base = self.base(text)
        known = {(a, b) for a, _, b in base}
        return base, sorted(base + [x for x in self.entropic(text) if (x[0], x[2]) not in known])


def joined(spans: list[tuple[int, int, int]]) -> str:
    return ",".join(f"{KINDS[k]}:{a}:{b}" for a, k, b in spans)


def scan_secrets(docs: DataFrame, text_col: str = "text", id_col: str = "doc_id", scanner: Scanner | None = None) -> DataFrame:
    """One row per row of docs: the id, base_spans and spans (`kind:start:end`, comma-joined) and
    the counts of each kind. One narrow pass without shuffle, in time proportional to the texts' lengths;
    null text counts as empty; rows with equal or null ids keep their own results; other columns are
    ignored, whatever their names; an empty table gives none.
    """
    scanner = scanner or Scanner()
    kind = docs.schema[id_col].dataType.simpleString()
    names = [f"n_{k}" for k in KINDS]

    def run(batches: Iterator[pa.RecordBatch]) -> Iterator[pa.RecordBatch]:
        for batch in batches:
            cols: list[list] = [[] for _ in range(6)]
            for text in batch.column(1):
                base, spans = scanner.scan(text.as_py() or "")
                for k in range(4):
                    cols[k].append(sum(x[1] == k for x in spans))
                cols[4].append(joined(base))
                cols[5].append(joined(spans))
            arrays = [pa.array(c, pa.int64()) for c in cols[:4]] + [pa.array(c, pa.string()) for c in cols[4:]]
            yield pa.RecordBatch.from_arrays([batch.column(0), *arrays], [id_col, *names, "base_spans", "spans"])

    schema = f"`{id_col}` {kind}, " + ", ".join(f"{n} long" for n in names) + ", base_spans string, spans string"
    return docs.select(id_col, text_col).mapInArrow(run, schema)
