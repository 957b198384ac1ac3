"""SimHash near-duplicates by anchor points: a covering code meets every close pair at an anchor. By default
fingerprints go to the anchors within the covering radius plus half the threshold, which is complete by
the halfway argument in links(); reach=2 is the plain form, radius plus threshold."""

from __future__ import annotations

import re
from collections.abc import Iterator
from functools import lru_cache
from itertools import combinations, product

import numpy as np
import pyarrow as pa
from pyspark.sql import Column, DataFrame
from pyspark.sql import Window as W
from pyspark.sql import functions as F

from flatspark.llm.common import NO_ID, discard, materialise, mix64, rowkey, utf8
from flatspark.llm.components import components

WORDS = re.compile(rb"[^\x20\x09-\x0D]+")
#: Perfect codes, as (length, generator polynomial, covering radius), over bits 0-22, 23-45 and
#: 46-60 of a fingerprint: two binary Golay codes and a Hamming code, 2**35 anchors together.
CODES = ((23, 0b110001110101, 3), (23, 0b110001110101, 3), (15, 0b10011, 1))
#: Members of an anchor up to which its pairs are compared one by one (see links).
CROWD = 64


def fingerprint(data: bytes, shingle: int = 3) -> int:
    """64 bits, each 1 if it is set in over half the XXH64 hashes (seed 42) of the word shingles."""
    from xxhash import xxh64_intdigest

    words = WORDS.findall(data.lower())
    if not words:
        return 0
    n = max(1, len(words) - shingle + 1)
    buf = b" ".join(words)
    ends = np.cumsum(np.fromiter(map(len, words), np.int64, len(words)) + 1) - 1
    starts = np.concatenate([[0], ends[:-1] + 1])[:n]
    ends = ends[min(shingle, len(words)) - 1 :]
    votes = np.zeros(64, np.int64)
    for i in range(0, n, 1 << 14):
        h = [xxh64_intdigest(buf[a:b], 42) for a, b in zip(starts[i : i + (1 << 14)].tolist(), ends[i : i + (1 << 14)].tolist(), strict=True)]
        votes += np.unpackbits(np.array(h, "<u8").view(np.uint8).reshape(-1, 8), axis=1, bitorder="little").sum(0, dtype=np.int64)
    return int(np.packbits(2 * votes > n, bitorder="little").view("<u8")[0])


def fingerprints(docs: DataFrame, shingle: int = 3, text_col: str = "text", id_col: str = "doc_id") -> DataFrame:
    """(doc_id, row, fp) for each row of docs: fp as a signed long, row a hash of the text; null texts
    have fingerprint 0."""

    def run(batches: Iterator[pa.RecordBatch]) -> Iterator[pa.RecordBatch]:
        for batch in batches:
            fp = np.array([fingerprint(x, shingle) for x in utf8(batch.column(2))], np.uint64).view(np.int64)
            yield pa.RecordBatch.from_arrays([batch.column(0), batch.column(1), pa.array(fp, pa.int64())], ["doc_id", "row", "fp"])

    return docs.select(F.col(id_col).cast("long").alias("doc_id"), rowkey(text_col=text_col).alias("row"), text_col).mapInArrow(run, "doc_id long, row long, fp long")


def _remainder(word: int, generator: int) -> int:
    top = generator.bit_length()
    while word.bit_length() >= top:
        word ^= generator << (word.bit_length() - top)
    return word


@lru_cache(maxsize=8)
def _code(length: int, generator: int, radius: int, excess: int) -> tuple[np.ndarray, list[np.ndarray]]:
    """(syndrome of each word, for each excess 0.. the error patterns of a syndrome, padded with -1).

    A word x has the codewords x ^ e where e has x's syndrome; in a perfect code one pattern of at
    most `radius` bits has it, so that excess 0 gives one codeword, and excess j those at distance
    radius + j.
    """
    unit = [_remainder(1 << i, generator) for i in range(length)]
    syndrome = np.zeros(1 << length, np.int16)
    for i, s in enumerate(unit):
        syndrome[1 << i : 2 << i] = syndrome[: 1 << i] ^ s
    n = 1 << (generator.bit_length() - 1)
    tables = []
    for j in range(excess + 1):
        found: list[list[int]] = [[] for _ in range(n)]
        for weight in range(radius + 1) if j == 0 else [radius + j]:
            for bits in combinations(range(length), weight):
                e = sum(1 << b for b in bits)
                found[syndrome[e]].append(e)
        width = max(map(len, found))
        tables.append(np.array([f + [-1] * (width - len(f)) for f in found], np.int64).reshape(n, width))
    return syndrome, tables


def anchors(fp: np.ndarray, reach: int = 1, codes: tuple = CODES, marked: bool = False) -> tuple[np.ndarray, np.ndarray]:
    """(anchor, index into fp) for all anchors whose distance from fp exceeds the codes' covering
    radii by at most `reach` bits in sum. Marked: the bits above the codes are part of the anchor."""
    fp = fp.astype(np.uint64)
    blocks, shift = [], 0
    for length, generator, radius in codes:
        syndrome, tables = _code(length, generator, radius, reach)
        x = ((fp >> np.uint64(shift)) & np.uint64((1 << length) - 1)).astype(np.int64)
        drop = generator.bit_length() - 1
        e = [t[syndrome[x]] for t in tables]
        blocks.append(([np.where(p < 0, -1, (x[:, None] ^ p) >> drop) for p in e], length - drop))
        shift += length
    out, owner = [], []
    top = (fp >> np.uint64(shift)).astype(np.int64)[:, None] if marked else np.zeros((len(fp), 1), np.int64)
    for excess in product(range(reach + 1), repeat=len(codes)):
        if sum(excess) > reach:
            continue
        whole, ok = top, np.ones((len(fp), 1), bool)
        for (words, bits), j in zip(blocks, excess, strict=True):
            w = words[j]
            whole = ((whole[:, :, None] << bits) | np.maximum(w, 0)[:, None, :]).reshape(len(fp), -1)
            ok = (ok[:, :, None] & (w >= 0)[:, None, :]).reshape(len(fp), -1)
        rows, cols = np.nonzero(ok)
        out.append(whole[rows, cols])
        owner.append(rows)
    return np.concatenate(out), np.concatenate(owner)


def links(nodes: DataFrame, distance: int = 2, reach: int | None = None, codes: tuple = CODES, marked: bool = False, crowd: int | None = None) -> DataFrame:
    """Edges (a, b) between distinct fingerprints (column fp) that make any two at most `distance`
    bits apart reachable from each other, and join no others.

    Each fingerprint is replicated to every anchor within the covering radius plus `reach`. With
    reach = distance a pair meets at the anchor that covers either one; the default, half the
    distance rounded up, is enough too, as the anchor that covers a word halfway between the two is
    that close to both. Within an anchor, pairs are compared. An anchor with over `crowd` members
    isn't compared pair by pair, which would be quadratic in a large group of near copies: its
    members meet at every word within half the distance instead, where all that meet are within
    the distance, and each is linked to the smallest.
    """
    if not 1 <= distance <= 2:
        raise ValueError("distance must be 1 or 2")
    reach = (distance + 1) // 2 if reach is None else reach
    crowd = CROWD if crowd is None else crowd

    def replicate(batches: Iterator[pa.RecordBatch]) -> Iterator[pa.RecordBatch]:
        for batch in batches:
            fp = batch.column(0).to_numpy(zero_copy_only=False)
            for i in range(0, len(fp), 4096):
                part = fp[i : i + 4096]
                at, owner = anchors(part.view(np.uint64), reach, codes, marked)
                yield pa.RecordBatch.from_arrays([pa.array(at, pa.int64()), pa.array(part[owner], pa.int64())], ["anchor", "fp"])

    # one shuffle; nearly all anchors have a single member and are dropped where they are counted
    placed = nodes.select("fp").mapInArrow(replicate, "anchor long, fp long")
    met = materialise(placed.withColumn("n", F.count(F.lit(1)).over(W.partitionBy("anchor"))).where("n > 1"), "anchors")
    few = met.where(F.col("n") <= crowd)
    x, y = few.select("anchor", F.col("fp").alias("a")), few.select("anchor", F.col("fp").alias("b"))
    near = F.bit_count(F.col("a").bitwiseXOR(F.col("b"))) <= distance
    compared = x.join(y, "anchor").where((F.col("a") < F.col("b")) & near).select("a", "b")

    many = met.where(F.col("n") > crowd).select("fp").distinct()
    if distance == 2:
        ball = F.concat(F.array(F.col("fp")), F.transform(F.sequence(F.lit(0), F.lit(63)), lambda i: F.col("fp").bitwiseXOR(F.call_function("shiftleft", F.lit(1).cast("long"), i))))
        spread = many.select("fp", F.explode(ball).alias("word"))
    else:  # at distance 1 a pair meets at its own words: each fingerprint at its 64 neighbours and itself
        ball = F.transform(F.sequence(F.lit(0), F.lit(63)), lambda i: F.struct(i.alias("i"), F.col("fp").bitwiseAND(F.bitwise_not(F.call_function("shiftleft", F.lit(1).cast("long"), i))).alias("w")))
        spread = many.select("fp", F.explode(ball).alias("word"))
    spread = materialise(spread, "words")
    least = spread.groupBy("word").agg(F.min("fp").alias("a"), F.count(F.lit(1)).alias("n")).where("n > 1").select("word", "a")
    starred = spread.join(least, "word").where("a <> fp").select("a", F.col("fp").alias("b"))
    return compared.unionAll(starred)


def near_duplicates(docs: DataFrame, shingle: int = 3, distance: int = 2, reach: int | None = None, text_col: str = "text", id_col: str = "doc_id") -> DataFrame:
    """(doc_id, row, fp, group, component_id) for each row of docs: fingerprints within `distance` bits
    are linked; group is a fingerprint that stands for all that are reachable, and component_id the
    smallest doc_id among them (of two groups, if rows that share an id are in both).

    Copies share a fingerprint, and only distinct fingerprints are replicated and compared; links
    and components stay distributed. Texts without words (null ones too) have fingerprint 0 and are
    linked like any other; rows that repeat an id keep a row each, and a null id counts as larger
    than all (component_id is null where nothing else is reachable). Long texts are hashed in parts and
    take time in proportion to their length; other columns are not looked at, whatever their names; an
    empty table gives none.
    """
    fps = materialise(fingerprints(docs, shingle, text_col, id_col), "fingerprints")
    nodes = materialise(fps.groupBy("fp").agg(F.min(F.coalesce("doc_id", F.lit(NO_ID))).alias("least")), "fingerprints")
    roots = components(links(nodes, distance, reach))
    grouped = nodes.join(roots, nodes.fp == roots.node, "left").select("fp", "least", F.coalesce("root", "fp").alias("root"))
    smallest = grouped.groupBy("root").agg(F.min("least").alias("component_id"))
    named = grouped.join(smallest, "root").select("fp", F.col("root").alias("group"), "component_id")
    out = fps.join(named, "fp")
    return out.select("doc_id", "row", "fp", "group", F.when(F.col("component_id") != NO_ID, F.col("component_id")).alias("component_id"))


#: Fingerprints of near_copies: the codes over their bits, and how many of them a text has. Fewer bits
#: find more; with 53, two texts that aren't alike rarely share an anchor.
VIEW_CODES = (*CODES[:2], (7, 0b1011, 1))
VIEW_BITS, VIEWS = 53, 12
#: Texts with candidates up to which their table (24 bytes each) is broadcast to pick them out.
MOST_WANTED = 200_000
#: Parts (of 16, by a hash of the pair) in which candidates are compared, one after the other: what the first
#: part joins needs no comparing in the second. All parts together are all pairs.
PARTS = ((0, 2), (2, 16))
#: The sample of texts whose repeated runs count as common (its share, and its size at most), and how
#: many of these runs go to the tasks. They decide only how many texts meet, never what is found.
SAMPLED_SHARE, SAMPLED_TEXTS, MOST_COMMON = 1 / 16, 50_000, 200_000


def word_views(data: bytes) -> np.ndarray:
    """The VIEWS fingerprints of a text. A view is a SimHash of the distinct words under a hash of its
    own; its number stands above its bits."""
    from xxhash import xxh64_intdigest

    h = np.array([xxh64_intdigest(w, 42) for w in set(WORDS.findall(data.lower()))], np.uint64)
    out = np.zeros(VIEWS, np.uint64)
    for v in range(VIEWS):
        bits = np.unpackbits(mix64(h + np.uint64(v)).astype("<u8").view(np.uint8).reshape(-1, 8), axis=1, bitorder="little")[:, :VIEW_BITS] if len(h) else np.zeros((0, VIEW_BITS), np.uint8)
        packed = np.packbits(np.concatenate([2 * bits.sum(0, dtype=np.int64) > len(h), np.zeros(64 - VIEW_BITS, bool)]), bitorder="little").view("<u8")[0]
        out[v] = packed | np.uint64(v << VIEW_BITS)
    return out.view(np.int64)


def shingles(data: bytes, k: int) -> np.ndarray:
    """Sorted 64-bit hashes of a text's distinct runs of k words; of fewer words, one run of all."""
    from xxhash import xxh64_intdigest

    words = WORDS.findall(data.lower())
    n = max(1, len(words) - k + 1) if words else 0
    return np.unique(np.array([xxh64_intdigest(b" ".join(words[i : i + k]), 42) for i in range(n)], np.uint64)).view(np.int64)


def _similar(least: float):
    def run(batches: Iterator[pa.RecordBatch]) -> Iterator[pa.RecordBatch]:
        for b in batches:
            keep = []
            for i, (x, y) in enumerate(zip(b.column(2), b.column(3), strict=True)):
                x, y = x.values.to_numpy(), y.values.to_numpy()
                both = len(np.intersect1d(x, y, assume_unique=True))
                if both >= least * (len(x) + len(y) - both):
                    keep.append(i)
            yield b.select(["a", "b"]).take(pa.array(keep, pa.int64()))

    return run


def _common_runs(rows: DataFrame, n_texts: int, k: int) -> tuple[np.ndarray, np.ndarray]:
    """(runs, how often) of the runs that a sample of the texts has more than once, by run; of more than
    MOST_COMMON, the most frequent."""
    share = min(SAMPLED_SHARE, SAMPLED_TEXTS / max(1, n_texts))

    def run(batches: Iterator[pa.RecordBatch]) -> Iterator[pa.RecordBatch]:
        for b in batches:
            found = [shingles(x, k) for x in utf8(b.column(0))]
            x, n = np.unique(np.concatenate(found) if found else np.empty(0, np.int64), return_counts=True)
            yield pa.RecordBatch.from_arrays([pa.array(x, pa.int64()), pa.array(n, pa.int64())], ["run", "n"])

    sample = rows.where(F.pmod(F.xxhash64("row"), F.lit(1 << 20)) < int(share * (1 << 20))).select("text")
    counts = sample.mapInArrow(run, "run long, n long").groupBy("run").agg(F.sum("n").alias("n")).where("n > 1")
    top = counts.orderBy(F.desc("n"), "run").limit(MOST_COMMON).toArrow()
    x, n = top.column(0).to_numpy(), top.column(1).to_numpy()
    o = np.argsort(x)
    return x[o], n[o]


def prefix(runs: np.ndarray, least: float, common: tuple[np.ndarray, np.ndarray]) -> np.ndarray:
    """The first of a text's runs in an order that all texts share: rare ones first, then by hash.

    Texts with a similarity of `least` have a share `least` of either one's runs in common, so that
    the first run they have in common is among these of both. This holds for any shared order;
    with rare runs first, few texts meet.
    """
    n = len(runs) - int(np.ceil(least * len(runs) - 1e-9)) + 1 if len(runs) else 0
    x, often = common
    if not len(x):
        return runs[:n]
    at = np.minimum(np.searchsorted(x, runs), len(x) - 1)
    return runs[np.argsort(np.where(x[at] == runs, often[at], 0), kind="stable")[:n]]


def _prefixes_allow(least: float):
    """Keeps the pairs (a, b) whose first runs (x, y; of n and m runs) leave a similarity of `least`
    possible. In the shared order one prefix ends before the other; what the texts have in common up
    to there is in both prefixes, and of the rest no more is in common than that text has left."""

    def run(batches: Iterator[pa.RecordBatch]) -> Iterator[pa.RecordBatch]:
        for b in batches:
            keep = []
            for i, (x, y, n, m) in enumerate(zip(b.column(2), b.column(3), b.column(4).to_pylist(), b.column(5).to_pylist(), strict=True)):
                x, y = x.values.to_numpy(), y.values.to_numpy()
                most = len(np.intersect1d(x, y, assume_unique=True)) + max(n - len(x), m - len(y))
                if min(most, n, m) * (1 + least) >= least * (n + m) - 1e-6:
                    keep.append(i)
            yield b.select(["a", "b"]).take(pa.array(keep, pa.int64()))

    return run


def near_copies(docs: DataFrame, k: int = 5, least: float = 0.8, text_col: str = "text", id_col: str = "doc_id") -> DataFrame:
    """(doc_id, row, group) for each row of docs: texts whose sets of k-word runs have a Jaccard
    similarity of `least` or more are in one group.

    A fingerprint of word runs changes in many bits at such a similarity; one of distinct words does
    so in few. Each text has several of these, any of which within two bits of another's makes the
    two candidates, by the same anchors as links(). Each candidate pair's runs are compared in full.
    Then texts that aren't joined by that meet by their first runs (see prefix), each with the least text
    that has the same. That joins most of a group at few comparisons, but it isn't complete. So last
    all texts that share one of their first runs and aren't joined yet are compared too, unless the
    places of the run rule it out: every pair that is similar enough is compared or joined before. Candidates are found for distinct
    texts only. Null texts count as empty; texts without words are alike; ids don't matter here; other
    columns are not looked at, whatever their names; an empty table gives none.
    """
    rows = docs.select(F.coalesce(F.col(id_col).cast("long"), F.lit(NO_ID)).alias("doc_id"), rowkey(text_col=text_col).alias("row"), F.col(text_col).alias("text"))
    common = _common_runs(rows, docs.count(), k)

    def look(batches: Iterator[pa.RecordBatch]) -> Iterator[pa.RecordBatch]:
        for b in batches:
            fps, first, n = [np.empty(0, np.int64)], [], []
            for x in utf8(b.column(2)):
                fps.append(word_views(x))
                runs = shingles(x, k)
                first.append(prefix(runs, least, common))
                n.append(len(runs))
            at = pa.array(np.arange(0, len(n) * VIEWS + 1, VIEWS), pa.int32())
            views = pa.ListArray.from_arrays(at, pa.array(np.concatenate(fps), pa.int64()))
            yield pa.RecordBatch.from_arrays([b.column(0), b.column(1), views, pa.array(first, pa.list_(pa.int64())), pa.array(n, pa.int32())], ["doc_id", "row", "fps", "first", "n"])

    seen = materialise(rows.mapInArrow(look, "doc_id long, row long, fps array<long>, first array<long>, n int"), "views")
    nodes = materialise(seen.groupBy("row").agg(F.min("doc_id").alias("doc_id"), F.max("fps").alias("fps"), F.max("first").alias("first"), F.max("n").alias("n")), "views")
    views = nodes.select("row", F.explode("fps").alias("fp"))
    heads = materialise(views.groupBy("fp").agg(F.min("row").alias("head")), "views")
    close = links(heads, 2, None, VIEW_CODES, True, 16)
    h = heads.select(F.col("fp").alias("a"), F.col("head").alias("x")), heads.select(F.col("fp").alias("b"), F.col("head").alias("y"))
    across = close.join(h[0], "a").join(h[1], "b").select(F.col("x").alias("a"), F.col("y").alias("b"))
    within = views.join(heads, "fp").select(F.col("head").alias("a"), F.col("row").alias("b"))

    # one shuffle; nearly all runs have a single text and are dropped where they are counted
    placed = nodes.select("row", "n", F.posexplode("first").alias("at", "run"))
    met = materialise(placed.withColumn("many", F.count(F.lit(1)).over(W.partitionBy("run"))).where("many > 1").drop("many"), "runs")

    def may_match(x: str, y: str) -> Column:
        """Whether the runs from the shared one on are enough, were it the first that the two share."""
        left = F.least(F.col(f"{x}.n") - F.col(f"{x}.at"), F.col(f"{y}.n") - F.col(f"{y}.at"))
        return left * (1 + least) >= least * (F.col(f"{x}.n") + F.col(f"{y}.n")) - 1e-6

    def compared(pairs: DataFrame) -> DataFrame:
        """Those of the pairs (a, b) that are similar enough, both ways round counted once. The first
        runs, a fifth of all, rule out most of the others, so that few texts are read again."""
        pairs = pairs.where("a <> b").select(F.least("a", "b").alias("a"), F.greatest("a", "b").alias("b")).distinct()
        asked = materialise(pairs, "pairs")
        x, y = (nodes.select(F.col("row").alias(r), F.col("first").alias(f), F.col("n").alias(n)) for r, f, n in (("a", "x", "n"), ("b", "y", "m")))
        pairs = asked.join(x, "a").join(y, "b").select("a", "b", "x", "y", "n", "m").mapInArrow(_prefixes_allow(least), "a long, b long")
        pairs = materialise(pairs, "pairs")
        wanted = pairs.select(F.col("a").alias("row")).unionAll(pairs.select(F.col("b").alias("row"))).distinct()
        named = materialise(wanted.join(nodes.select("row", "doc_id"), "row"), "wanted")
        wanted = F.broadcast(named) if named.count() <= MOST_WANTED else named

        def cut(batches: Iterator[pa.RecordBatch]) -> Iterator[pa.RecordBatch]:
            for b in batches:
                runs = [shingles(x, k) for x in utf8(b.column(1))]
                yield pa.RecordBatch.from_arrays([b.column(0), pa.array(runs, pa.list_(pa.int64()))], ["row", "runs"])

        runs = rows.join(wanted, ["doc_id", "row"]).select("row", "text").dropDuplicates(["row"]).mapInArrow(cut, "row long, runs array<long>")
        runs = materialise(runs, "runs")
        both = pairs.join(runs.toDF("a", "x"), "a").join(runs.toDF("b", "y"), "b").select("a", "b", "x", "y")
        similar = materialise(both.mapInArrow(_similar(least), "a long, b long"), "similar")
        discard(asked, pairs, named, runs)
        return similar

    def joined(edges: DataFrame) -> tuple[DataFrame, DataFrame]:
        """(roots, members of each run with their root), written."""
        roots = materialise(components(edges), "roots")
        members = met.join(roots, F.col("row") == F.col("node"), "left").select("run", F.struct("row", "at", "n", F.coalesce("root", "row").alias("root")).alias("x"))
        return roots, materialise(members, "runs")

    def strays_of(split: DataFrame) -> DataFrame:
        """(run, y): the texts outside the largest group of their run, where a run has several."""
        sizes = split.groupBy("run", "x.root").agg(F.count(F.lit(1)).alias("n"))
        largest = sizes.groupBy("run").agg(F.max(F.struct("n", "root")).alias("top"), F.count(F.lit(1)).alias("groups")).where("groups > 1").select("run", F.col("top.root").alias("top"))
        return split.join(largest, "run").where("x.root <> top").select("run", F.col("x").alias("y"))

    def of_part(pairs: DataFrame, low: int, high: int) -> DataFrame:
        """The pairs, whichever way round, whose hash lies in the part."""
        return pairs.where(F.pmod(F.xxhash64(F.least("a", "b"), F.greatest("a", "b")), F.lit(16)).between(low, high - 1))

    # what is joined needs no more comparing: first by fingerprints, then by the least text of each first run
    candidates, edges = across.unionAll(within), None
    for part in PARTS:
        now = of_part(candidates, *part)
        if edges is None:
            edges = compared(now)
            continue
        roots = materialise(components(edges), "roots")
        x, y = (roots.select(F.col("node").alias(c), F.col("root").alias(r)) for c, r in (("a", "x"), ("b", "y")))
        now = now.join(x, "a", "left").join(y, "b", "left").where(F.coalesce("x", "a") != F.coalesce("y", "b"))
        edges = edges.unionAll(compared(now.select("a", "b")))
        discard(roots)
    roots, split = joined(edges)
    stars = split.groupBy("run").agg(F.min("x").alias("y")).join(split, "run").where((F.col("x.root") != F.col("y.root")) & may_match("x", "y"))
    edges = edges.unionAll(compared(stars.select(F.col("y.row").alias("a"), F.col("x.row").alias("b"))))
    discard(roots, split)
    # last, of a run's texts those outside its largest group meet all others
    for part in PARTS:
        roots, split = joined(edges)
        strays = strays_of(split)
        apart = strays.join(split, "run").where((F.col("x.root") != F.col("y.root")) & may_match("x", "y"))
        edges = edges.unionAll(compared(of_part(apart.select(F.col("x.row").alias("a"), F.col("y.row").alias("b")), *part)))
        discard(roots, split)
    last = components(edges)
    discard(nodes, heads, met)
    return seen.select("doc_id", "row").join(last, F.col("row") == F.col("node"), "left").select(F.when(F.col("doc_id") != NO_ID, F.col("doc_id")).alias("doc_id"), "row", F.coalesce("root", "row").alias("group"))


def keep_representatives(docs: DataFrame, k: int = 5, least: float = 0.8, text_col: str = "text", id_col: str = "doc_id") -> DataFrame:
    """The rows of docs, with their columns, that stand for their group of near copies: the one with
    the smallest id, and of rows that share it the one with the smallest text hash."""
    found = near_copies(docs, k, least, text_col, id_col)
    order = F.struct(F.coalesce("doc_id", F.lit(NO_ID)).alias("i"), F.col("row").alias("r"))
    best = found.groupBy("group").agg(F.min(order).alias("b")).select(F.col("b.i").alias("i"), F.col("b.r").alias("r"))
    whole = F.struct(*[F.col(f"`{c}`") for c in docs.columns]).alias("doc")
    named = docs.select(whole, F.coalesce(F.col(id_col).cast("long"), F.lit(NO_ID)).alias("i"), rowkey(text_col=text_col).alias("r"))
    one = F.row_number().over(W.partitionBy("i", "r").orderBy(F.lit(0)))  # equal rows stay once
    kept = named.join(best, ["i", "r"], "left_semi").withColumn("n", one).where("n = 1")
    return kept.select(*[F.col("doc").getField(c).alias(c) for c in docs.columns])
