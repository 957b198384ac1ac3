"""Exact substring dedup: content-defined anchors, then a hash-compared suffix sort of what is left.

A byte goes if a string of `length` bytes over it also starts in a document with a smaller id. Each
such string (window) has an anchor: its k-gram with the least hash, which depends on the window's
content only, so that equal windows have equal anchors wherever they stand. Windows in a row that
share an anchor form a span, and the spans of one anchor meet in one task:

1. Spans with equal prefix-polynomial hashes are taken as equal: all but those of the smallest id go.
   Each such claim names the place that it copies. Claims in a row that copy one place in a row are
   joined, their bytes are sent to the document that they copy, and compared there, byte by byte.
2. Where an anchor has several different spans, these may still share some windows. Their texts are
   fetched, and their suffixes sorted: two suffixes are compared by the length of their common
   extension, found by binary search over prefix hashes; neighbours in the order that share
   `length` bytes, checked byte by byte, are equal windows.

The hashes' base is drawn anew for each call. Should any claim be false, or equal windows stand apart in
the sorted order, the whole is done again under another base, so that hashes never decide a result.
"""

from __future__ import annotations

import hashlib
from collections.abc import Iterator
from functools import lru_cache
from random import SystemRandom

import numpy as np
import pyarrow as pa
from pyspark.sql import DataFrame, SparkSession
from pyspark.sql import functions as F

from flatspark.llm.common import NO_ID, PrefixHash, materialise, mix64, rowkey, utf8, width

#: Bytes that are hashed together; a longer text is cut into pieces that overlap by length - 1.
BLOCK = 2 << 20
#: A task's spans are compared in as many shares by anchor, one after the other, to save memory.
SHARES = 8
COVER = np.dtype([("s", "<u4"), ("n", "<u2")])
PENDING = np.dtype([("k", "<u8"), ("s", "<u4"), ("n", "u1")])
#: As COVER, with the document, row and start that the span is taken to copy.
CLAIM = np.dtype([("s", "<u4"), ("n", "<u2"), ("hd", "<i8"), ("hr", "<i8"), ("hs", "<u4")])
MISLED = b"!"
#: Runs under different bases until one without a false claim; each fails about once in 2**40 times.
TRIES = 5


@lru_cache(maxsize=2)
def _hasher(base: int) -> PrefixHash:
    return PrefixHash(base)


def spans(pieces: list[bytes], length: int = 50, k: int = 20, base: int = 0x9E3779B97F4A7C15) -> tuple[np.ndarray, ...]:
    """(anchor hash, span hash, piece, start, windows) of all spans of the pieces, which together
    have fewer than 2**24 bytes. A span of n windows covers its start and n - 1 + length bytes."""
    p = _hasher(base)
    data = np.frombuffer(b"".join(pieces), np.uint8)
    sizes = np.fromiter(map(len, pieces), np.int64, len(pieces))
    first = np.cumsum(sizes) - sizes
    counts = np.maximum(sizes - length + 1, 0)
    total = int(counts.sum())
    if not total:
        none = np.empty(0, np.int64)
        return none.view(np.uint64), none.view(np.uint64), none, none, none
    h = p.prefixes(data)
    n = len(data) - k + 1
    gram = mix64((h[k:] - h[:-k]) * p.back[:n])
    # the least hash of each row of w k-grams and, in the low bits, its leftmost place
    w = length - k + 1
    least = gram >> np.uint64(24) << np.uint64(24) | np.arange(n, dtype=np.uint64)
    size = 1
    while 2 * size <= w:
        least = np.minimum(least[:-size], least[size:])
        size *= 2
    if size < w:
        least = np.minimum(least[: len(least) - (w - size)], least[w - size :])
    piece = np.repeat(np.arange(len(pieces)), counts)
    start = np.arange(total) - np.repeat(np.cumsum(counts) - counts, counts) + np.repeat(first, counts)
    anchor = (least[start] & np.uint64(0xFFFFFF)).astype(np.int64)
    new = np.ones(total, bool)
    new[1:] = (anchor[1:] != anchor[:-1]) | (piece[1:] != piece[:-1])
    at = np.nonzero(new)[0]
    windows = np.diff(np.append(at, total))
    s = start[at]
    whole = p.spans(h, s, s + windows - 1 + length)
    return gram[anchor[at]], mix64(whole + windows.astype(np.uint64) * np.uint64(0x9E3779B97F4A7C15)), piece[at], s - first[piece[at]], windows


def _six(x: np.ndarray) -> bytes:
    """The low 48 bits of each number, byte plane by byte plane."""
    return np.ascontiguousarray(x.astype("<u8").view(np.uint8).reshape(-1, 8)[:, :6].T).tobytes()


def _unsix(data: memoryview, n: int) -> np.ndarray:
    out = np.zeros((n, 8), np.uint8)
    out[:, :6] = np.frombuffer(data, np.uint8, 6 * n).reshape(6, n).T
    return out.view("<u8").ravel()


def _planes(x: np.ndarray) -> bytes:
    return np.ascontiguousarray(x.view(np.uint8).reshape(len(x), -1).T).tobytes()


def _unplanes(data: memoryview, n: int, dtype: str) -> np.ndarray:
    d = np.dtype(dtype)
    return np.ascontiguousarray(np.frombuffer(data, np.uint8, n * d.itemsize).reshape(d.itemsize, n).T).view(d).ravel()


def _part_keys(spark: SparkSession, n: int) -> list[int]:
    """For each of n partitions an int that Spark's hash partitioning deals to it."""
    rows = spark.range(40 * n + 64).select(F.col("id").cast("int").alias("i")).groupBy(F.pmod(F.hash("i"), F.lit(n)).alias("p")).agg(F.min("i").alias("i")).collect()
    found = {r.p: r.i for r in rows}
    return [found.get(p, p) for p in range(n)]


def _deal(keys: list[int], key: np.ndarray) -> np.ndarray:
    """The partition of each anchor hash, from bits that are not among the 48 that are sent."""
    return ((key >> np.uint64(40)) % np.uint64(len(keys))).astype(np.int64)


def _blocks(batches: Iterator[pa.RecordBatch], length: int) -> Iterator[tuple[list[tuple[int, int, int]], list[bytes]]]:
    """Pieces of texts in blocks: ((doc, row, offset), bytes)."""
    owners: list[tuple[int, int, int]] = []
    pieces: list[bytes] = []
    size = 0
    for batch in batches:
        for doc, row, text in zip(batch.column(0).to_pylist(), batch.column(1).to_pylist(), batch.column(2), strict=True):
            data = (text.as_py() or "").encode()
            for a in range(0, max(1, len(data) - length + 1), BLOCK):
                piece = data[a : a + BLOCK + length - 1]
                if len(piece) < length:
                    continue
                owners.append((doc, row, a))
                pieces.append(piece)
                size += len(piece)
                if size >= BLOCK:
                    yield owners, pieces
                    owners, pieces, size = [], [], 0
    if pieces:
        yield owners, pieces


def _emit_anchors(keys: list[int], length: int, k: int, base: int):
    def run(batches: Iterator[pa.RecordBatch]) -> Iterator[pa.RecordBatch]:
        for owners, pieces in _blocks(batches, length):
            key, span, piece, start, windows = spans(pieces, length, k, base)
            table = np.array(owners, np.int64)
            part = _deal(keys, key)
            order = np.argsort(part, kind="stable")
            cuts = np.searchsorted(part[order], np.arange(len(keys) + 1))
            out_part, out = [], []
            for p in range(len(keys)):
                i = order[cuts[p] : cuts[p + 1]]
                if not len(i):
                    continue
                used, local = np.unique(piece[i], return_inverse=True)
                at = (start[i] + table[piece[i], 2]).astype("<u4")
                out_part.append(keys[p])
                out.append(b"".join([np.array([len(i), len(used)], "<u4").tobytes(), _planes(table[used, 0]), _planes(table[used, 1]), _six(key[i]), _six(span[i]), _planes(local.astype("<u4")), _planes(at), windows[i].astype(np.uint8).tobytes()]))
            yield pa.RecordBatch.from_arrays([pa.array(out_part, pa.int32()), pa.array(out, pa.binary())], ["part", "payload"])

    return run


def _read_anchors(payload: bytes) -> tuple[np.ndarray, ...]:
    v = memoryview(payload)
    n, m = map(int, np.frombuffer(v, "<u4", 2))
    at = 8
    doc = _unplanes(v[at:], m, "<i8")
    row = _unplanes(v[at + 8 * m :], m, "<i8")
    at += 16 * m
    key = _unsix(v[at:], n)
    span = _unsix(v[at + 6 * n :], n)
    at += 12 * n
    local = _unplanes(v[at:], n, "<u4")
    start = _unplanes(v[at + 4 * n :], n, "<u4")
    windows = np.frombuffer(v, np.uint8, n, at + 8 * n)
    return key, span, doc[local], row[local], start, windows


def _runs(*columns: np.ndarray) -> np.ndarray:
    """Where a new run of equal values begins, in columns sorted together."""
    new = np.ones(len(columns[0]), bool)
    if len(new):
        new[1:] = np.logical_or.reduce([c[1:] != c[:-1] for c in columns])
    return new


def _by_doc(kind: int, doc: np.ndarray, row: np.ndarray, records: np.ndarray) -> Iterator[pa.RecordBatch]:
    """A row per document: kind, doc_id, row and the records' bytes."""
    order = np.lexsort((records["s"], row, doc))
    doc, row, records = doc[order], row[order], records[order]
    at = np.append(np.nonzero(_runs(doc, row))[0], len(doc))
    for i in range(0, len(at) - 1, 10_000):
        part = at[i : i + 10_001]
        data = [records[a:b].tobytes() for a, b in zip(part[:-1].tolist(), part[1:].tolist(), strict=True)]
        yield pa.RecordBatch.from_arrays([pa.array([kind] * len(data), pa.int32()), pa.array(doc[part[:-1]], pa.int64()), pa.array(row[part[:-1]], pa.int64()), pa.array(data, pa.binary())], ["kind", "doc_id", "row", "payload"])


DECIDED = "kind int, doc_id long, row long, payload binary"


def _decide(batches: Iterator[pa.RecordBatch]) -> Iterator[pa.RecordBatch]:
    """Of the anchors of one partition: spans that an equal span of a smaller id covers, by their hashes
    (kind 2), and spans whose anchor has others in other documents, to be compared by text (kind 1)."""
    found: list[list[tuple[np.ndarray, ...]]] = [[] for _ in range(SHARES)]
    for b in batches:
        for payload in b.column(1).to_pylist():
            columns = _read_anchors(payload)
            share = columns[0] % np.uint64(SHARES)
            for i in range(SHARES):
                found[i].append(tuple(c[share == i] for c in columns))
    while found:
        if read := found.pop():
            yield from _judge(*map(np.concatenate, zip(*read, strict=True)))


def _judge(key, span, doc, row, start, windows) -> Iterator[pa.RecordBatch]:
    if not len(key):
        return
    order = np.lexsort((doc, span, key))
    key, span, doc, row, start, windows = (x[order] for x in (key, span, doc, row, start, windows))
    new_key = _runs(key)
    new_span = new_key | _runs(key, span)
    at_key, at_span = np.nonzero(new_key)[0], np.nonzero(new_span)[0]
    group, same = np.cumsum(new_key) - 1, np.cumsum(new_span) - 1
    several = (np.minimum.reduceat(doc, at_key) != np.maximum.reduceat(doc, at_key)) & (np.add.reduceat(new_span.astype(np.int64), at_key) > 1)
    head = at_span[same]
    covered = doc > doc[head]
    pending = several[group] & ~covered
    for kind, mask, dtype in ((2, covered, CLAIM), (1, pending, PENDING)):
        if mask.any():
            records = np.zeros(int(mask.sum()), dtype)
            records["s"], records["n"] = start[mask], windows[mask]
            if kind == 1:
                records["k"] = key[mask]
            else:
                h = head[mask]
                records["hd"], records["hr"], records["hs"] = doc[h], row[h], start[h]
            yield from _by_doc(kind, doc[mask], row[mask], records)


def _claimed(length: int):
    """(doc_id, row, at, piece): what the claims of a text say stands at `at` in another document.
    Spans in a row that copy a place in a row are one piece, so that few bytes are sent twice. Copies of
    one text claim the same, which a task sends once."""

    def run(batches: Iterator[pa.RecordBatch]) -> Iterator[pa.RecordBatch]:
        sent: set[bytes] = set()
        for batch in batches:
            for text, payloads in zip(utf8(batch.column(0)), batch.column(1).to_pylist(), strict=True):
                r = np.frombuffer(b"".join(payloads), CLAIM)
                s, e = r["s"].astype(np.int64), r["s"].astype(np.int64) + r["n"] - 1 + length
                shift = r["hs"].astype(np.int64) - s
                o = np.lexsort((s, shift, r["hr"], r["hd"]))
                r, s, e, shift = r[o], s[o], e[o], shift[o]
                new = _runs(r["hd"], r["hr"], shift)
                new[1:] |= s[1:] > e[:-1]  # spans have the same order by start and by end
                at = np.flatnonzero(new)
                end = e[np.append(at[1:], len(e)) - 1]
                for i in range(0, len(at), 4096):
                    a, b = at[i : i + 4096], end[i : i + 4096]
                    rows = []
                    for hd, hr, hs, x, y in zip(r["hd"][a].tolist(), r["hr"][a].tolist(), r["hs"][a].tolist(), s[a].tolist(), b.tolist(), strict=True):
                        piece = text[x:y]
                        key = hashlib.blake2b(piece, digest_size=16, salt=b"%x" % (hs & 0xFFFFFFFF), key=b"%x,%x" % (hd, hr)).digest()
                        if key not in sent:
                            sent.add(key)
                            rows.append((hd, hr, hs, piece))
                    if len(sent) > 1 << 20:
                        sent.clear()
                    if rows:
                        yield pa.RecordBatch.from_arrays([pa.array(c, t) for c, t in zip(zip(*rows, strict=True), (pa.int64(), pa.int64(), pa.int32(), pa.binary()), strict=True)], ["doc_id", "row", "at", "piece"])

    return run


def _emit_texts(keys: list[int], length: int):
    """The texts of pending spans, dealt by anchor again: payloads of (numbers, concatenated bytes)."""

    def run(batches: Iterator[pa.RecordBatch]) -> Iterator[pa.RecordBatch]:
        for batch in batches:
            data, recs, docs, rows = [], [], [], []
            for doc, row, text, payloads in zip(batch.column(0).to_pylist(), batch.column(1).to_pylist(), utf8(batch.column(2)), batch.column(3).to_pylist(), strict=True):
                r = np.frombuffer(b"".join(payloads), PENDING)
                recs.append(r)
                docs.append(np.full(len(r), doc, np.int64))
                rows.append(np.full(len(r), row, np.int64))
                data += [text[s : s + n - 1 + length] for s, n in zip(r["s"].tolist(), r["n"].tolist(), strict=True)]
            if not data:
                continue
            r, doc, row = np.concatenate(recs), np.concatenate(docs), np.concatenate(rows)
            total = len(keys) * SHARES
            part = (r["k"] % np.uint64(total)).astype(np.int64)
            order = np.argsort(part, kind="stable")
            cuts = np.searchsorted(part[order], np.arange(total + 1))
            out_part, share, out = [], [], []
            for p in np.unique(part).tolist():
                i = order[cuts[p] : cuts[p + 1]]
                if len(i):
                    out_part.append(keys[p // SHARES])
                    share.append(p % SHARES)
                    out.append(b"".join([np.array([len(i)], "<u4").tobytes(), doc[i].tobytes(), row[i].tobytes(), r["s"][i].tobytes(), r["n"][i].tobytes(), *[data[j] for j in i.tolist()]]))
            yield pa.RecordBatch.from_arrays([pa.array(out_part, pa.int32()), pa.array(share, pa.int32()), pa.array(out, pa.binary())], ["part", "share", "payload"])

    return run


class FalseHash(Exception):
    """Two different strings have one hash."""


class SuffixSort:
    """Sorts suffixes of a buffer by their first `length` bytes, comparing them by hash."""

    def __init__(self, data: np.ndarray, length: int, base: int = 0x9E3779B97F4A7C15):
        self.data = np.concatenate([data, np.zeros(length, np.uint8)])
        self.length = length
        self.p = _hasher(base)
        self.h = self.p.prefixes(self.data)

    def hashes(self, at: np.ndarray, size) -> np.ndarray:
        return self.p.spans(self.h, at, at + size)

    def extension(self, a: np.ndarray, b: np.ndarray) -> np.ndarray:
        """Length of the common prefix of suffixes a and b, up to `length`: binary search."""
        low, high = np.zeros(len(a), np.int64), np.full(len(a), self.length, np.int64)
        for _ in range(int(self.length).bit_length()):
            mid = (low + high + 1) // 2
            equal = self.hashes(a, mid) == self.hashes(b, mid)
            low, high = np.where(equal, mid, low), np.where(equal, high, np.minimum(mid - 1, high))
            high = np.maximum(low, high)
        return low

    def _less(self, a: np.ndarray, b: np.ndarray, or_equal: bool) -> np.ndarray:
        """Whether the a-th suffix is smaller than the b-th (or equal). Eight bytes decide most pairs,
        and the hash of all `length` bytes the equal ones; the place of the first difference is
        searched for the others only."""
        x, y = self.eight[a], self.eight[b]
        out = x < y
        tie = np.flatnonzero(x == y)
        a, b = a[tie], b[tie]
        same = self.whole[a] == self.whole[b]
        out[tie[same]] = or_equal
        if not same.all():
            tie, a, b = tie[~same], self.at[a[~same]], self.at[b[~same]]
            n = np.minimum(self.extension(a, b), self.length - 1)
            out[tie] = self.data[a + n] < self.data[b + n]
        return out

    def argsort(self, at: np.ndarray) -> np.ndarray:
        """Mergesort of the suffixes starting at `at`, bottom up: in each round all pairs of
        neighbouring runs are merged at once, every element finding its rank in the other run by
        binary search."""
        self.at, self.whole = at, self.hashes(at, self.length)
        self.eight = np.zeros(len(at), np.uint64)
        for j in range(8):
            self.eight = self.eight << np.uint64(8) | self.data[at + j]
        n, run = len(at), 1
        order, i = np.arange(n), np.arange(n)
        while run < n:
            begin = i // (2 * run) * (2 * run)
            left = i - begin < run
            lo = np.where(left, np.minimum(begin + run, n), begin)
            hi = np.where(left, np.minimum(begin + 2 * run, n), begin + run)
            base = lo.copy()
            # a left element counts smaller ones on the right, a right one also equal ones on the left
            for side, or_equal in ((left, False), (~left, True)):
                todo = np.flatnonzero(side & (lo < hi))
                while len(todo):
                    mid = (lo[todo] + hi[todo]) // 2
                    before = self._less(order[mid], order[todo], or_equal)
                    lo[todo[before]] = mid[before] + 1
                    hi[todo[~before]] = mid[~before]
                    todo = todo[lo[todo] < hi[todo]]
            merged = np.full_like(order, -1)
            merged[np.where(left, i, i - run) + lo - base] = order
            if (merged < 0).any():  # two have one rank: the comparisons contradict each other
                raise FalseHash
            order = merged
            run *= 2
        return order

    def equal(self, a: np.ndarray, b: np.ndarray) -> tuple[np.ndarray, bool]:
        """Whether suffixes share `length` bytes: by hash, then byte by byte; and whether any two that
        have one hash don't."""
        same = self.hashes(a, self.length) == self.hashes(b, self.length)
        i = np.nonzero(same)[0]
        offsets = np.arange(self.length)
        for j in range(0, len(i), 1 << 14):
            k = i[j : j + (1 << 14)]
            same[k] = (self.data[a[k][:, None] + offsets] == self.data[b[k][:, None] + offsets]).all(1)
        return same, not same[i].all()


def repeated_windows(data: np.ndarray, at: np.ndarray, doc: np.ndarray, length: int, base: int = 0x9E3779B97F4A7C15) -> np.ndarray:
    """Which of the windows starting at `at` (of documents doc) equal one of a smaller document. Raises
    FalseHash if a hash has misled the order."""
    out = np.zeros(len(at), bool)
    if not len(at):
        return out
    sort = SuffixSort(data, length, base)
    h = sort.hashes(at, length)
    o = np.lexsort((doc, h))
    new = _runs(h[o])
    first = np.nonzero(new)[0]
    several = doc[o][first] != doc[o][np.append(first[1:], len(o)) - 1]
    keep = o[several[np.cumsum(new) - 1]]  # only windows whose hash occurs in several documents need sorting
    distinct = int(several.sum())
    if not len(keep):
        return out
    owner = keep[sort.argsort(at[keep])]
    new = np.ones(len(owner), bool)
    same, misled = sort.equal(at[owner[:-1]], at[owner[1:]])
    # equal windows have equal hashes: if each hash's windows stand together and are equal, all is right
    if misled or int(_runs(h[owner]).sum()) != distinct:
        raise FalseHash
    new[1:] = ~same
    least = np.minimum.reduceat(doc[owner], np.nonzero(new)[0])[np.cumsum(new) - 1]
    out[owner] = doc[owner] > least
    return out


def _compare(length: int, base: int):
    """Spans that equal windows of smaller ids cover (kind 0); a payload MISLED where a hash was false."""

    def compare(payloads: list[bytes]) -> Iterator[pa.RecordBatch]:
        docs, rows, starts, counts, texts = [], [], [], [], []
        for payload in payloads:
            n = int(np.frombuffer(payload, "<u4", 1)[0])
            docs.append(np.frombuffer(payload, "<i8", n, 4))
            rows.append(np.frombuffer(payload, "<i8", n, 4 + 8 * n))
            starts.append(np.frombuffer(payload, "<u4", n, 4 + 16 * n))
            counts.append(np.frombuffer(payload, "u1", n, 4 + 20 * n))
            texts.append(np.frombuffer(payload, np.uint8, -1, 4 + 21 * n))
        doc, row, start = np.concatenate(docs), np.concatenate(rows), np.concatenate(starts).astype(np.int64)
        windows = np.concatenate(counts).astype(np.int64)
        sizes = windows - 1 + length
        begin = np.cumsum(sizes) - sizes
        owner = np.repeat(np.arange(len(doc)), windows)
        shift = np.arange(int(windows.sum())) - np.repeat(np.cumsum(windows) - windows, windows)
        try:
            hit = repeated_windows(np.concatenate(texts), begin[owner] + shift, doc[owner], length, base)
        except FalseHash:
            yield pa.RecordBatch.from_arrays([pa.array([0], pa.int32()), pa.array(doc[:1], pa.int64()), pa.array(row[:1], pa.int64()), pa.array([MISLED], pa.binary())], ["kind", "doc_id", "row", "payload"])
            return
        owner, place = owner[hit], (start[owner] + shift)[hit]
        if len(owner):
            at = np.nonzero(_runs(owner) | np.append(True, place[1:] != place[:-1] + 1))[0]
            records = np.zeros(len(at), COVER)
            records["s"], records["n"] = place[at], np.diff(np.append(at, len(place)))
            yield from _by_doc(0, doc[owner[at]], row[owner[at]], records)

    def run(batches: Iterator[pa.RecordBatch]) -> Iterator[pa.RecordBatch]:
        found: list[list[bytes]] = [[] for _ in range(SHARES)]
        for batch in batches:
            for share, payload in zip(batch.column(1).to_pylist(), batch.column(2).to_pylist(), strict=True):
                found[share].append(payload)
        while found:
            if payloads := found.pop():
                yield from compare(payloads)

    return run


def _cut(length: int, with_text: bool):
    def run(batches: Iterator[pa.RecordBatch]) -> Iterator[pa.RecordBatch]:
        for batch in batches:
            ids, cols = batch.column(0), [[] for _ in range(7)]
            for text, covers, claims in zip(utf8(batch.column(1)), batch.column(2).to_pylist(), batch.column(3).to_pylist(), strict=True):
                runs: list[tuple[int, int]] = []
                kept = text
                misled = MISLED in (covers or ())
                if (covers or claims) and not misled:
                    change = np.zeros(len(text) + 1, np.int32)
                    for payloads, dtype in ((covers, COVER), (claims, CLAIM)):
                        r = np.frombuffer(b"".join(payloads or ()), dtype)
                        a = r["s"].astype(np.int64)
                        np.add.at(change, a, 1)
                        np.add.at(change, a + r["n"] - 1 + length, -1)
                    gone = np.cumsum(change)[:-1] > 0
                    edge = np.flatnonzero(np.diff(np.concatenate([[0], gone.view(np.int8), [0]])))
                    runs = [(int(x), int(y)) for x, y in zip(edge[::2], edge[1::2], strict=True)]
                    kept = np.frombuffer(text, np.uint8)[~gone].tobytes()
                for c, v in zip(cols, (len(text), len(text) - len(kept), len(runs), hashlib.sha256(kept).hexdigest(), kept if with_text else None, [{"a": a, "b": b} for a, b in runs] if with_text else None, misled), strict=True):
                    c.append(v)
            span = pa.list_(pa.struct([("a", pa.int64()), ("b", pa.int64())]))
            kinds = [pa.int64(), pa.int64(), pa.int64(), pa.string(), pa.binary(), span, pa.bool_()]
            yield pa.RecordBatch.from_arrays([ids, *[pa.array(c, t) for c, t in zip(cols, kinds, strict=True)]], ["doc_id", "n_bytes", "n_removed", "n_spans", "kept_sha256", "kept", "removed", "misled"])

    return run


def remove_substrings(docs: DataFrame, length: int = 50, k: int = 20, with_text: bool = False, text_col: str = "text", id_col: str = "doc_id", base: int | None = None) -> DataFrame:
    """One row per row of docs: doc_id, n_bytes, n_removed, n_spans (maximal removed runs),
    kept_sha256 and, with_text, kept (the remaining bytes) and removed (the runs).

    Strings are judged on the input; matches never cross documents. Null text is empty. Rows that
    share an id don't remove each other's bytes; a null id counts as larger than all, and rows with
    null ids don't remove each other's bytes either. Texts below `length` bytes stay whole; long ones
    are hashed in pieces and never held more than once. Other columns of docs are not looked at, so that
    their names don't matter; an empty table gives none. `base` is the first base of the hashes.
    """
    if length < 8 or not 1 <= length - k + 1 <= 255:
        raise ValueError("length must be 8 or more, and k from length - 254 to length")
    draw = SystemRandom()
    for _ in range(TRIES):
        base = draw.getrandbits(64) | 1 if base is None else base
        out = _removed(docs, length, k, text_col, id_col, with_text, base)
        if out.where("misled").limit(1).count() == 0:
            out = out.where("not misled").drop("misled")
            return out if with_text else out.drop("kept", "removed")
        base = None
    raise RuntimeError(f"hashes were false under each of {TRIES} bases")


def _removed(docs: DataFrame, length: int, k: int, text_col: str, id_col: str, with_text: bool, base: int) -> DataFrame:
    """The rows of remove_substrings, written; and rows with misled = true for what hashes got wrong."""
    n = width(docs)
    keys = _part_keys(docs.sparkSession, n)
    rows = docs.select(F.coalesce(F.col(id_col).cast("long"), F.lit(NO_ID)).alias("doc_id"), rowkey(text_col=text_col).alias("row"), F.coalesce(F.col(text_col), F.lit("")).alias("text"))
    sent = rows.mapInArrow(_emit_anchors(keys, length, k, base), "part int, payload binary").repartition(n, "part")
    decided = materialise(sent.mapInArrow(_decide, DECIDED), "spans")

    def gathered(spans: DataFrame, name: str) -> DataFrame:
        return spans.repartition(n, "doc_id", "row").groupBy("doc_id", "row").agg(F.collect_list("payload").alias(name))

    # the same exchange of the texts serves all joins
    texts = rows.repartition(n, "doc_id", "row")
    fetched = texts.join(gathered(decided.where("kind = 1"), "payloads"), ["doc_id", "row"]).select("doc_id", "row", "text", "payloads")
    compared = fetched.mapInArrow(_emit_texts(keys, length), "part int, share int, payload binary").repartition(n, "part").mapInArrow(_compare(length, base), DECIDED)
    claims = gathered(decided.where("kind = 2"), "claims")
    covers = gathered(compared, "covers")
    joined = texts.join(covers, ["doc_id", "row"], "left").join(claims, ["doc_id", "row"], "left").select("doc_id", "text", "covers", "claims")
    out = joined.mapInArrow(_cut(length, with_text), "doc_id long, n_bytes long, n_removed long, n_spans long, kept_sha256 string, kept binary, removed array<struct<a:long,b:long>>, misled boolean")
    out = out.withColumn("doc_id", F.when(F.col("doc_id") != NO_ID, F.col("doc_id")))

    pieces = texts.join(claims, ["doc_id", "row"]).select("text", "claims").mapInArrow(_claimed(length), "doc_id long, row long, at int, piece binary")
    there = F.substring(F.col("text").cast("binary"), F.col("at") + 1, F.octet_length("piece"))
    false = pieces.repartition(n, "doc_id", "row").join(texts, ["doc_id", "row"]).where(there != F.col("piece")).select("doc_id")
    return materialise(out.unionByName(false.withColumn("misled", F.lit(True)), allowMissingColumns=True), "removed")
