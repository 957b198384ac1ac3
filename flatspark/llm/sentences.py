"""Substring dedup by sliding sentence spans: repeated runs of consecutive sentences are removed."""

from __future__ import annotations

import hashlib
import re
from collections.abc import Iterator

import numpy as np
import pyarrow as pa
from pyspark.sql import DataFrame
from pyspark.sql import functions as F
from xxhash import xxh3_64_intdigest

from flatspark.llm.common import NO_ID, rowkey, width

#: A sentence ends after the blanks that follow its stops, or with its line. A match begins at the blanks,
#: so that stops without blanks cost one step each.
END = re.compile(rb"(?<=[.!?])[\x20\x09\x0b-\x0d]+|\n")
WORD = re.compile(rb"[^\x20\x09-\x0D]+")
#: Words on either side within which a long sentence's cuts have the least hash.
NEAR = 4
#: Rows that a task looks over at a time for repeats of its own.
LOCAL = 1 << 21


def least_places(sentences: list[list[bytes]]) -> list[list[int]]:
    """Of each list of words the places, but the first, of the words whose hash is the least within NEAR
    words on either side: they depend on the words around them only. All lists in one go."""
    if not sentences:
        return []
    gap = [_MOST] * NEAR
    hashes = [*gap]
    begin = []
    for words in sentences:
        begin.append(len(hashes))
        hashes += map(xxh3_64_intdigest, words)
        hashes += gap
    h = np.array(hashes, np.uint64)
    n = len(h) - 2 * NEAR
    mid = h[NEAR : NEAR + n]
    least = np.ones(n, bool)
    for k in range(1, NEAR + 1):
        least &= (mid < h[NEAR - k : NEAR - k + n]) & (mid <= h[NEAR + k : NEAR + k + n])
    at = np.flatnonzero(least) + NEAR
    out = []
    for words, a, i, j in zip(sentences, begin, np.searchsorted(at, begin).tolist(), np.searchsorted(at, [a + len(w) for w, a in zip(sentences, begin, strict=True)]).tolist(), strict=True):
        out.append([c for c in (at[i:j] - a).tolist() if c])
    return out


_MOST = (1 << 64) - 1


def cuts(n: int, places: list[int], most_words: int) -> list[int]:
    """Where a sentence of n words is cut: at the places, and after every most_words words without one."""
    out: list[int] = []
    last = 0
    for c in [*places, n]:
        out += range(last + most_words, c, most_words)
        out.append(c)
        last = c
    return out


def units(data: bytes, most_words: int = 16) -> list[tuple[int, int, bytes, int]]:
    """(start, end, words, number of words) of each sentence, words in lower case (A-Z) and joined by
    single spaces. A sentence of more than most_words words is several units, cut where its words say
    (least_places), so that a passage is cut alike wherever it stands in a sentence. Units without words
    join the one before."""
    found: list[list] = []
    at, low = 0, data.lower()
    last = 0  # of the end before; blanks before the first word join what follows
    for e in [*[m.end() for m in END.finditer(data)], len(data)]:
        words = low[last:e].split()
        last = e
        if words:
            found.append([at, e, words])
            at = e
        elif found:
            found[-1][1] = at = e
    long = iter(least_places([w for _, _, w in found if len(w) > most_words]))
    out: list[tuple[int, int, bytes, int]] = []
    for a, e, words in found:
        if len(words) <= most_words:
            out.append((a, e, b" ".join(words), len(words)))
            continue
        places = [m.start() for m in WORD.finditer(data, a, e)]
        i = 0
        for j in cuts(len(words), next(long), most_words):
            out.append((a if i == 0 else places[i], e if j == len(words) else places[j], b" ".join(words[i:j]), j - i))
            i = j
    return out


def spans(found: list[tuple[int, int, bytes, int]], k: int = 2, least_words: int = 16) -> list[tuple[int, int]]:
    """(first unit, end) of the shortest run of k or more consecutive units with least_words words or
    more from each unit on; of a text that has none, one run of all if it has half as many words."""
    n = len(found)
    ends = np.cumsum([0, *[u[3] for u in found]])
    to = np.maximum(np.searchsorted(ends, ends[:-1] + least_words), np.arange(n) + k)
    out = [(i, int(j)) for i, j in enumerate(to) if j <= n]
    return out or ([(0, n)] if 2 * ends[-1] >= least_words else [])


def digest(found: list[tuple[int, int, bytes, int]], i: int, j: int) -> bytes:
    """128 bits of BLAKE2: nobody can make two different runs with one digest."""
    return hashlib.blake2b(b" ".join([u[2] for u in found[i:j]]), digest_size=16).digest()


def _new(*columns: np.ndarray) -> np.ndarray:
    """Which rows differ from the one before, in columns sorted together."""
    out = np.ones(len(columns[0]), bool)
    out[1:] = np.logical_or.reduce([c[1:] != c[:-1] for c in columns])
    return out


def _emit(k: int, least_words: int, most_words: int):
    """Rows (h, g, doc_id, at, again): of each digest (two longs) a task's first place, which other
    tasks may precede, and its other places, which are repeats for sure and carry another key, so that
    a span in a third of all documents sends one row per task to the others' place."""

    def flush(h: list, doc: list, at: list) -> pa.RecordBatch:
        x = np.frombuffer(b"".join(h), "<i8").reshape(-1, 2)
        x, g, d, p = x[:, 0], x[:, 1], np.array(doc, np.int64), np.array(at, np.int64)
        o = np.lexsort((p, d, g, x))
        o = o[_new(x[o], g[o], d[o], p[o])]  # rows that are equal in all have the same places
        x, g, d, p = x[o], g[o], d[o], p[o]
        again = np.zeros(len(x), bool)
        again[1:] = (x[1:] == x[:-1]) & (g[1:] == g[:-1])
        x, g = np.where(again, d ^ (p << 20), x), np.where(again, 0, g)
        return pa.RecordBatch.from_arrays([pa.array(x, pa.int64()), pa.array(g, pa.int64()), pa.array(d, pa.int64()), pa.array(p, pa.int64()), pa.array(again, pa.bool_())], ["h", "g", "doc_id", "at", "again"])

    def run(batches: Iterator[pa.RecordBatch]) -> Iterator[pa.RecordBatch]:
        h: list[bytes] = []
        doc: list[int] = []
        at: list[int] = []
        for batch in batches:
            for d, row, text in zip(batch.column(0).to_pylist(), batch.column(1).to_pylist(), batch.column(2), strict=True):
                found = units((text.as_py() or "").encode(), most_words)
                low = (row & 0x7FFFFFFF) << 32
                runs = spans(found, k, least_words)
                h += [digest(found, i, j) for i, j in runs]
                doc += [d] * len(runs)
                at += [low | i for i, _ in runs]
                if len(h) >= LOCAL:
                    yield flush(h, doc, at)
                    h, doc, at = [], [], []
        if h:
            yield flush(h, doc, at)

    return run


def _repeats(batches: Iterator[pa.RecordBatch]) -> Iterator[pa.RecordBatch]:
    """(doc_id, at) of the places that are not their digest's first, by (doc_id, at)."""
    parts = [[b.column(i).to_numpy(zero_copy_only=False) for i in range(5)] for b in batches if b.num_rows]
    if not parts:
        return
    h, g, d, p, again = (np.concatenate(x) for x in zip(*parts, strict=True))
    sure = again.astype(bool)
    i = np.nonzero(~sure)[0]
    o = i[np.lexsort((p[i], d[i], g[i], h[i]))]
    o = o[_new(h[o], g[o], d[o], p[o])]
    late = np.zeros(len(o), bool)
    late[1:] = (h[o][1:] == h[o][:-1]) & (g[o][1:] == g[o][:-1])
    out = np.concatenate([np.nonzero(sure)[0], o[late]])
    yield pa.RecordBatch.from_arrays([pa.array(d[out], pa.int64()), pa.array(p[out], pa.int64())], ["doc_id", "at"])


def _remove(k: int, least_words: int, most_words: int, with_text: bool):
    def run(batches: Iterator[pa.RecordBatch]) -> Iterator[pa.RecordBatch]:
        for batch in batches:
            cols: list[list] = [[] for _ in range(7)]
            for text, places in zip(batch.column(1), batch.column(2).to_pylist(), strict=True):
                data = (text.as_py() or "").encode()
                found = units(data, most_words)
                change = np.zeros(len(found) + 1, np.int32)
                if places:
                    ends = dict(spans(found, k, least_words))
                    for i in places:
                        change[i] += 1
                        change[ends[i]] -= 1
                gone = np.cumsum(change)[:-1] > 0
                runs: list[list[int]] = []
                n_words = 0
                for i in np.flatnonzero(gone).tolist():
                    a, b, _, n = found[i]
                    n_words += n
                    if runs and runs[-1][1] == a:
                        runs[-1][1] = b
                    else:
                        runs.append([a, b])
                kept, at = [], 0
                for a, b in runs:
                    kept.append(data[at:a])
                    at = b
                whole = b"".join([*kept, data[at:]])
                for c, v in zip(cols, (len(found), int(gone.sum()), n_words, len(runs), len(whole), hashlib.sha256(whole).hexdigest(), whole.decode("utf-8", "replace") if with_text else None), strict=True):
                    c.append(v)
            arrays = [pa.array(c, pa.int64()) for c in cols[:5]] + [pa.array(c, pa.string()) for c in cols[5:]]
            yield pa.RecordBatch.from_arrays([batch.column(0), *arrays], ["doc_id", "n_sentences", "n_removed", "n_removed_words", "n_spans", "kept_bytes", "kept_sha256", "kept"])

    return run


def remove_repeated_sentences(docs: DataFrame, k: int = 2, least_words: int = 16, most_words: int = 16, with_text: bool = False, text_col: str = "text", id_col: str = "doc_id") -> DataFrame:
    """One row per row of docs: doc_id, n_sentences, n_removed, n_removed_words, n_spans (maximal
    removed runs), kept_bytes, kept_sha256 and, with_text, kept.

    From every sentence on, the shortest run of k or more sentences with least_words words or more is
    digested; a run's first place is that with the smallest (doc_id, row, sentence), and sentences
    covered by a run that stands at another place are removed, in the same document too. Sentences of
    more than most_words words count as several, cut where their words say, so that a passage is found
    without stops, and behind any number of other words. Very long texts take time in proportion to
    their length. Null text is empty; rows that share an id are told apart by 31 bits of their text's
    hash, and equal rows with equal ids keep or lose the same sentences; a null id counts as larger than
    all. Other columns of docs are not looked at, so that their names don't matter; an empty table
    gives none.
    """
    n = width(docs)
    low = F.expr("row & 2147483647")
    rows = docs.select(F.coalesce(F.col(id_col).cast("long"), F.lit(NO_ID)).alias("doc_id"), rowkey(text_col=text_col).alias("row"), F.col(text_col).alias("text"))
    sent = rows.mapInArrow(_emit(k, least_words, most_words), "h long, g long, doc_id long, at long, again boolean").repartition(n, "h", "g")
    late = sent.mapInArrow(_repeats, "doc_id long, at long")
    late = late.groupBy("doc_id", F.expr("at >> 32").alias("low")).agg(F.collect_set(F.expr("cast(at & 4294967295 as int)")).alias("places"))
    both = rows.withColumn("low", low).join(late, ["doc_id", "low"], "left").select("doc_id", "text", "places")
    out = both.mapInArrow(_remove(k, least_words, most_words, with_text), "doc_id long, n_sentences long, n_removed long, n_removed_words long, n_spans long, kept_bytes long, kept_sha256 string, kept string")
    out = out.withColumn("doc_id", F.when(F.col("doc_id") != NO_ID, F.col("doc_id")))
    return out if with_text else out.drop("kept")
