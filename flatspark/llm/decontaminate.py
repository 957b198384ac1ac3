"""Benchmark decontamination: one Aho-Corasick automaton over the benchmark's word windows."""

from __future__ import annotations

import re
from collections.abc import Iterator

import pyarrow as pa
from pyspark.sql import DataFrame
from pyspark.sql import functions as F

from flatspark.llm.common import materialise, utf8

#: After lower-casing A-Z: runs of digits, a-z and code points from U+0080 on.
WORDS = re.compile(rb"[0-9a-z\x80-\xff]+")
#: Text of one block of the benchmark, in bytes; a longer benchmark is scanned for in blocks.
BLOCK_BYTES = 32 << 20


def words(data: bytes) -> list[bytes]:
    """Normalised words. bytes.lower() changes A-Z only."""
    return WORDS.findall(data.lower())


class Automaton:
    """All windows of `size` consecutive words of the items (an item with fewer is one window), as
    sequences of word numbers in one Aho-Corasick automaton."""

    def __init__(self, items: list[tuple[object, bytes]], size: int = 10):
        import ahocorasick

        self.ids: dict[bytes, int] = {}
        windows: dict[tuple[int, ...], set] = {}
        for item, data in items:
            w = tuple(self.ids.setdefault(x, len(self.ids) + 1) for x in words(data))
            for i in range(max(1, len(w) - size + 1) if w else 0):
                windows.setdefault(w[i : i + size], set()).add(item)
        self.machine = ahocorasick.Automaton(ahocorasick.STORE_ANY, ahocorasick.KEY_SEQUENCE)
        for w, owners in windows.items():
            self.machine.add_word(w, (len(w), owners))
        if windows:
            self.machine.make_automaton()
        self.any = bool(windows)

    def search(self, ws: list[bytes]) -> tuple[list[tuple[int, int]], set]:
        """(merged runs of hit words as [start, end), items with a window in the text)."""
        if not self.any:
            return [], set()
        get = self.ids.get
        seq = tuple([get(w, 0) for w in ws])
        runs: list[list[int]] = []
        found: set = set()
        for end, (n, owners) in self.machine.iter(seq) if any(seq) else ():
            found |= owners
            a, b = end - n + 1, end + 1
            while runs and a <= runs[-1][1]:
                a, b = min(a, runs[-1][0]), max(b, runs[-1][1])
                runs.pop()
            runs.append([a, b])
        return [(a, b) for a, b in runs], found


def _blocks(benchmark: DataFrame, item_col: str, text_col: str, block_bytes: int) -> Iterator[tuple[bool, list[tuple[object, bytes]]]]:
    """(whether it is the last, items) of blocks of about block_bytes; each is read when it is asked for."""
    items = benchmark.select(F.col(item_col).cast("string").alias("item"), F.coalesce(F.col(text_col), F.lit("")).alias("text"))
    total = items.agg(F.coalesce(F.sum(F.octet_length("text")), F.lit(0))).first()[0]
    n = max(1, -(-total // block_bytes))
    for k in range(n):
        rows = (items if n == 1 else items.where(F.pmod(F.xxhash64("item", "text"), F.lit(n)) == k)).collect()
        yield k == n - 1, [(r[0], r[1].encode()) for r in rows]


SPEC = "n_words long, runs array<struct<a:int,b:int>>, items array<string>, offsets array<struct<a:int,b:int>>"
_SPAN = pa.list_(pa.struct([("a", pa.int32()), ("b", pa.int32())]))


def _spans(pairs: list[tuple[int, int]]) -> list[dict]:
    return [{"a": a, "b": b} for a, b in pairs]


def _scan(items: list[tuple[object, bytes]], size: int):
    holder: list[Automaton] = []

    def run(batches: Iterator[pa.RecordBatch]) -> Iterator[pa.RecordBatch]:
        if not holder:
            holder.append(Automaton(items, size))
        for batch in batches:
            counts, runs, owners, offsets = [], [], [], []
            for data in utf8(batch.column(1)):
                ws = words(data)
                r, found = holder[0].search(ws)
                counts.append(len(ws))
                runs.append(_spans(r))
                owners.append(sorted(x for x in found if x is not None))
                offsets.append(_spans(_offsets(data, r)))
            yield pa.RecordBatch.from_arrays([batch.column(0), pa.array(counts, pa.int64()), pa.array(runs, _SPAN), pa.array(owners, pa.list_(pa.string())), pa.array(offsets, _SPAN)], [batch.schema.names[0], "n_words", "runs", "items", "offsets"])

    return run


def _offsets(data: bytes, runs: list[tuple[int, int]]) -> list[tuple[int, int]]:
    """The code points of the runs' words in the text, counted on from run to run."""
    if not runs:
        return []
    at = [m.span() for m in WORDS.finditer(data.lower())]
    out, seen, last = [], 0, 0
    for a, b in runs:
        start, end = at[a][0], at[b - 1][1]
        first = seen + len(data[last:start].decode("utf-8", "replace"))
        seen, last = first + len(data[start:end].decode("utf-8", "replace")), end
        out.append((first, seen))
    return out


def _merge(batches: Iterator[pa.RecordBatch]) -> Iterator[pa.RecordBatch]:
    """Of rows (i, h, n_words, and lists of the blocks' runs, items and offsets) what one block would give."""
    for batch in batches:
        runs, items, offsets = [], [], []
        for r, owners, o in zip(*[batch.column(i).to_pylist() for i in (3, 4, 5)], strict=True):
            out: list[list[int]] = []
            for (a, b), (x, y) in sorted(((p["a"], p["b"]), (q["a"], q["b"])) for rs, os in zip(r, o, strict=True) for p, q in zip(rs, os, strict=True)):
                if out and a <= out[-1][1]:
                    out[-1][1], out[-1][3] = max(b, out[-1][1]), max(y, out[-1][3])
                else:
                    out.append([a, b, x, y])
            runs.append(_spans([(a, b) for a, b, _, _ in out]))
            offsets.append(_spans([(x, y) for _, _, x, y in out]))
            items.append(sorted({x for xs in owners for x in xs}))
        yield pa.RecordBatch.from_arrays([*batch.columns[:3], pa.array(runs, _SPAN), pa.array(items, pa.list_(pa.string())), pa.array(offsets, _SPAN)], ["i", "h", "n_words", "runs", "items", "offsets"])


def find_contamination(docs: DataFrame, benchmark: DataFrame, size: int = 10, text_col: str = "text", id_col: str = "doc_id", item_col: str = "item_id", block_bytes: int = BLOCK_BYTES) -> DataFrame:
    """One row per row of docs: the id, n_words, n_hit (words inside an occurrence of a window),
    items (ids as sorted strings), runs (hit words) and offsets (their code points in the original).

    One narrow pass over docs for each block of the benchmark, whose results are written before the
    next block is read, so that no process holds more than one block; the usual benchmark is one block.
    The result doesn't depend on the blocks. Null texts and texts without words have no windows; items
    with null ids count for hits but are not listed; repeated rows keep a row each; very long texts take
    time in proportion to their length; an empty benchmark leaves every document clean, and empty docs
    give no rows. Other columns of docs are not looked at, whatever their names.
    """
    kind = docs.schema[id_col].dataType.simpleString()
    whole = F.aggregate("runs", F.lit(0).cast("long"), lambda s, r: s + r["b"] - r["a"])
    done: DataFrame | None = None
    keyed = docs.select(F.struct(F.col(id_col).alias("i"), F.xxhash64(F.coalesce(F.col(text_col), F.lit(""))).alias("h")).alias("k"), F.col(text_col))
    for last, items in _blocks(benchmark, item_col, "text", block_bytes):
        if last and done is None:
            found = docs.select(id_col, text_col).mapInArrow(_scan(items, size), f"`{id_col}` {kind}, {SPEC}")
            return found.withColumn("n_hit", whole)
        # the blocks' results of a row are merged by id and text: ids may repeat
        out = keyed.distinct().mapInArrow(_scan(items, size), f"k struct<i:{kind},h:long>, {SPEC}")
        out = materialise(out if done is None else out.where(F.size("runs") > 0), "hits")
        done = out if done is None else done.unionAll(out)
    lists = [F.collect_list(F.struct("runs", "items", "offsets")).alias("x")]
    once = done.groupBy("k").agg(F.max("n_words").alias("n_words"), *lists).select("k.i", "k.h", "n_words", "x.runs", "x.items", "x.offsets")
    once = once.mapInArrow(_merge, f"i {kind}, h long, {SPEC}").withColumn("n_hit", whole).alias("o")
    rows = keyed.select("k.i", "k.h").alias("d")
    both = rows.join(once, F.col("d.i").eqNullSafe(F.col("o.i")) & (F.col("d.h") == F.col("o.h")))
    return both.select(F.col("d.i").alias(id_col), "n_words", "runs", "items", "offsets", "n_hit")


def drop_contaminated(docs: DataFrame, benchmark: DataFrame, size: int = 10, text_col: str = "text", item_col: str = "item_id", block_bytes: int = BLOCK_BYTES) -> DataFrame:
    """The rows of docs, with their columns, in which no window of the benchmark occurs. One narrow
    pass for each block of the benchmark, written before the next block is read."""
    place = docs.columns.index(text_col)

    def keep(items: list[tuple[object, bytes]]):
        holder: list[Automaton] = []

        def run(batches: Iterator[pa.RecordBatch]) -> Iterator[pa.RecordBatch]:
            if not holder:
                holder.append(Automaton(items, size))
            for batch in batches:
                clean = [not holder[0].search(words(x))[0] for x in utf8(batch.column(place))]
                yield batch.filter(pa.array(clean, pa.bool_()))

        return run

    for last, items in _blocks(benchmark, item_col, "text", block_bytes):
        docs = docs.mapInArrow(keep(items), docs.schema)
        docs = docs if last else materialise(docs, "clean")
    return docs
