"""A hashed maximum-entropy language model with a class-factored softmax.

P(word | context) = P(class | context) P(cell | class, context) P(word | cell). Words are told apart by
their bytes. The classes, 16 with 16 cells each, are learned from counts: frequent words are grouped by
the words that stand beside them, over all training texts; the most frequent words of a class have a
cell of their own, the others share one with words that keep the same company; rare words go to the
rare cell of the class that their letters speak for. The first two factors are softmaxes whose logits
sum hashed n-gram and skip features of the context; the last one is the word's share of its cell's
counts, with one added for each word and one unknown word. They sum to 1 over all words and, for each
cell, one unknown word.

The features are trained by rounds over all training documents: tasks start from the same weights, make
gradient steps of their own in numpy batches, and each weight's changes are averaged by how often the
tasks have touched it, in whole numbers, so that the order of the sums doesn't matter. The counts grow
with the input, the tables of weights with its square root.
"""

from __future__ import annotations

import zlib
from collections import Counter, defaultdict
from collections.abc import Iterator
from dataclasses import dataclass, field
from itertools import count, repeat
from math import ceil, log2

import numpy as np
import pyarrow as pa
from pyspark import Broadcast
from pyspark.sql import Column, DataFrame
from pyspark.sql import functions as F
from pyspark.sql.pandas.types import to_arrow_type

from flatspark.llm.common import discard, materialise, mix64

CLASSES = MEMBERS = 16
CELLS = CLASSES * MEMBERS
#: Cells of a class for single words; all others but the last are for groups, the last for rare words.
OWN = 8
#: Of a token's features those that the class and the cell within a class are told by.
FOR_CLASS, FOR_CELL = (0, 1, 3), (0, 1, 2)
#: Slots of the class table are 2 to this number at least, those of the members twice as many.
LEAST_BITS = 10
#: Tokens of one gradient step or scoring batch, and bytes of text that are looked at together.
STEP, BLOCK = 8192, 2 << 20
#: Parts in which the tasks' changes are summed; training tasks for each core.
PARTS, WAVES = 64, 3
#: Bytes of changes that the driver takes at once.
TAKEN = 32 << 20
#: Most words whose counts go to the tasks that score; others are joined. Most words that are grouped by
#: the words beside them, and how many of the most frequent ones count as such.
FREQUENT, GROUPED, PROBES = 200_000, 32_768, 64
#: Steps of a weight's change that make 1, as it is sent.
UNIT = 2048
#: Rows of the letters' table.
LETTERS = 1 << 14
#: The token that ends a text: words are never empty.
END = b""
BEGIN = np.uint64(0x14057B7EF767814F)


# ---- tokens ----


@dataclass
class Tokens:
    """Of some texts: the different words, each token's word, and the tokens of each text. If some words had
    numbers before (Numbers), words holds the others, whose numbers follow."""

    words: list[bytes]
    at: np.ndarray
    counts: np.ndarray


class Numbers:
    """Numbers words: some known ones by their place, others of each call after these."""

    def __init__(self, known: list[bytes]):
        self.known = len(known)
        self.number: dict[bytes, int] = defaultdict(None, zip(known, range(len(known)), strict=True))

    def __call__(self, texts: list[bytes]) -> Tokens:
        """Lower-cased words (A-Z), then END."""
        number = self.number
        number.default_factory = count(self.known).__next__
        get = number.__getitem__
        lists = []
        for t in texts:
            words = t.lower().split()
            words.append(END)
            lists.append(np.fromiter(map(get, words), np.int32, len(words)))
        new = [number.popitem()[0] for _ in range(len(number) - self.known)]  # the last ones
        return Tokens(new[::-1], np.concatenate(lists) if lists else np.empty(0, np.int32), np.array([len(x) for x in lists], np.int64))


def tokens(texts: list[bytes]) -> Tokens:
    return Numbers([])(texts)


def look_up(number: dict[bytes, int], words: list[bytes], other: int) -> np.ndarray:
    return np.fromiter(map(number.get, words, repeat(other)), np.int64, len(words))


def _blocks(batches: Iterator[pa.RecordBatch]) -> Iterator[tuple[list[bytes], list[tuple]]]:
    """Texts (first column) and the other columns' values, in blocks of about BLOCK bytes."""
    texts: list[bytes] = []
    others: list[tuple] = []
    size = 0
    for batch in batches:
        rest = list(zip(*[c.to_pylist() for c in batch.columns[1:]], strict=True)) if batch.num_columns > 1 else [()] * batch.num_rows
        for text, other in zip(batch.column(0), rest, strict=True):
            data = (text.as_py() or "").encode()
            texts.append(data)
            others.append(other)
            size += len(data)
            if size >= BLOCK:
                yield texts, others
                texts, others, size = [], [], 0
    if texts:
        yield texts, others


def _count(batches: Iterator[pa.RecordBatch]) -> Iterator[pa.RecordBatch]:
    """(w, c), summed within the task as far as bounded memory goes."""
    held: Counter[bytes] = Counter()

    def rows() -> Iterator[pa.RecordBatch]:
        words = list(held)
        for i in range(0, len(words), 100_000):
            part = words[i : i + 100_000]
            yield pa.RecordBatch.from_arrays([pa.array(part, pa.binary()), pa.array([held[w] for w in part], pa.int64())], ["w", "c"])

    for texts, _ in _blocks(batches):
        for t in texts:
            held.update(t.lower().split())
        held[END] += len(texts)
        if len(held) >= 1 << 20:
            yield from rows()
            held.clear()
    yield from rows()


def word_counts(docs: DataFrame, text_col: str = "text") -> DataFrame:
    """(w, c): each word's bytes and count over all texts, written."""
    return materialise(docs.select(text_col).mapInArrow(_count, "w binary, c long").groupBy("w").agg(F.sum("c").alias("c")), "counts")


def frequent_words(counts: DataFrame, most: int) -> tuple[list[bytes], np.ndarray]:
    """(words, counts) above the lowest level of counts that leaves at most `most` words, most frequent
    first: levels are eighths of powers of two, so that there are a few hundred."""
    level = F.floor(F.log2("c") * 8).cast("int")
    sizes = sorted(((r.level, r.n) for r in counts.groupBy(level.alias("level")).agg(F.count(F.lit(1)).alias("n")).collect()), reverse=True)
    total, lowest = 0, None
    for at, n in sizes:
        if total + n > most:
            break
        total, lowest = total + n, at
    if lowest is None:
        return [], np.empty(0, np.int64)
    rows = counts.where(level >= lowest).select("w", "c").toArrow()
    found = sorted(zip(rows.column(0).to_pylist(), rows.column(1).to_pylist(), strict=True), key=lambda x: (-x[1], x[0]))
    return [w for w, _ in found], np.array([c for _, c in found], np.int64)


# ---- classes ----


def _company(frequent: list[bytes], n: int, probes: int):
    """Of the first n frequent words how often each of the first `probes` stands within two words."""
    top = frequent[:n]

    def run(batches: Iterator[pa.RecordBatch]) -> Iterator[pa.RecordBatch]:
        rank = {w: i for i, w in enumerate(top)}
        total = np.zeros(n * probes, np.int64)
        for texts, _ in _blocks(batches):
            lists = [look_up(rank, [*t.lower().split(), END], n) for t in texts]
            r = np.concatenate(lists)
            doc = np.repeat(np.arange(len(lists)), [len(x) for x in lists])
            pairs = []
            for k in (1, 2):
                a, b, same = r[:-k], r[k:], doc[:-k] == doc[k:]
                for x, y in ((a, b), (b, a)):
                    ok = np.flatnonzero(same & (x < n) & (y < probes))
                    pairs.append(x[ok] * probes + y[ok])
            np.add.at(total, np.concatenate(pairs), 1)
        parts = np.array_split(total, PARTS)
        yield pa.RecordBatch.from_arrays([pa.array(range(PARTS), pa.int32()), pa.array([zlib.compress(x.tobytes(), 1) for x in parts], pa.binary())], ["part", "data"])

    return run


def _add_up(batches: Iterator[pa.RecordBatch]) -> Iterator[pa.RecordBatch]:
    """The sum of each part, one message after the other."""
    found: dict[int, np.ndarray] = {}
    for b in batches:
        for part, data in zip(b.column(0).to_pylist(), b.column(1), strict=True):
            x = np.frombuffer(zlib.decompress(data.as_py()), np.int64)
            found[part] = found[part] + x if part in found else x
    for part, x in found.items():
        yield pa.RecordBatch.from_arrays([pa.array([part], pa.int32()), pa.array([zlib.compress(x.tobytes(), 1)], pa.binary())], ["part", "data"])


def _groups(x: np.ndarray, weight: np.ndarray, k: int, rounds: int = 25) -> np.ndarray:
    """Weighted k-means of the rows of x; starts from the heaviest row, then each time from the row whose
    weight times squared distance to the chosen ones is largest."""
    if len(x) <= k:
        return np.arange(len(x))
    centres = [x[weight.argmax()]]
    far = ((x - centres[0]) ** 2).sum(1)
    for _ in range(k - 1):
        centres.append(x[(far * weight).argmax()])
        far = np.minimum(far, ((x - centres[-1]) ** 2).sum(1))
    c = np.array(centres)
    label = np.zeros(len(x), np.int64)
    for _ in range(rounds):
        label = ((c**2).sum(1) - 2 * x @ c.T).argmin(1)
        n = np.bincount(label, weight, k)
        for i in np.flatnonzero(n):
            mine = label == i
            c[i] = weight[mine] @ x[mine] / n[i]
    return label


def _letters(words: list[bytes]) -> tuple[np.ndarray, np.ndarray]:
    """(rows of the letters' table, where each word's begin): runs of three bytes of the word, a blank
    before and two after it, so that every word has one."""
    sizes = np.fromiter(map(len, words), np.int64, len(words)) + 3
    data = np.frombuffer(b"".join([b" " + w + b"  " for w in words]), np.uint8).astype(np.uint64)
    code = data[:-2] | data[1:-1] << np.uint64(8) | data[2:] << np.uint64(16)
    begin = np.cumsum(sizes) - sizes
    keep = np.ones(len(code), bool)
    keep[(begin[1:, None] - [2, 1]).ravel()] = False  # those that run on into the next word
    first = begin - 2 * np.arange(len(words))
    return (mix64(code[keep]) & np.uint64(LETTERS - 1)).astype(np.int64), first


@dataclass
class Cells:
    """Which cell a word is in: by a table for grouped words, by its letters for others. Of the frequent words
    also their list, cells and hashes, so that tasks needn't find them again and again."""

    of_word: dict[bytes, int]
    votes: np.ndarray  # (LETTERS, CLASSES) log shares
    frequent: list[bytes] = field(default_factory=list)

    def __post_init__(self):
        self.known, self.hashes = self.find(self.frequent), _word_hashes(self.frequent)

    def of(self, t: Tokens) -> tuple[np.ndarray, np.ndarray]:
        """(cells, hashes) of the frequent words and the others of t."""
        return np.concatenate([self.known, self.find(t.words)]), np.concatenate([self.hashes, _word_hashes(t.words)])

    def find(self, words: list[bytes]) -> np.ndarray:
        out = look_up(self.of_word, words, -1)
        rare = np.flatnonzero(out < 0)
        for at in range(0, len(rare), 512):  # few enough for their votes to stay in the cache
            some = rare[at : at + 512]
            rows, first = _letters([words[i] for i in some.tolist()])
            score = np.add.reduceat(self.votes.take(rows, 0), first, axis=0)
            out[some] = score.argmax(1) * MEMBERS + MEMBERS - 1
        return out


def learn_cells(docs: DataFrame, frequent: list[bytes], counts: np.ndarray, text_col: str = "text") -> Cells:
    """Groups the most frequent words by the words beside them, over all texts of docs."""
    n = min(len(frequent), GROUPED)
    probes = min(n, PROBES)
    votes = np.zeros((LETTERS, CLASSES), np.float32)
    if not n:
        return Cells({}, votes)
    sent = docs.select(text_col).mapInArrow(_company(frequent, n, probes), "part int, data binary")
    parts = {r.part: np.frombuffer(zlib.decompress(r.data), np.int64) for r in sent.repartition(PARTS, "part").mapInArrow(_add_up, "part int, data binary").collect()}
    empty = np.array_split(np.zeros(n * probes, np.int64), PARTS)
    beside = np.concatenate([parts.get(i, empty[i]) for i in range(PARTS)]).reshape(n, probes).astype(float)
    weight = counts[:n].astype(float)
    # a few rows' worth of the whole keeps words that were seen a few times near the middle
    overall = beside.sum(0) / max(beside.sum(), 1)
    share = beside + 4 * overall
    x = np.sqrt(share / np.maximum(share.sum(1, keepdims=True), 1e-12))
    of_class = _groups(x, weight, CLASSES)
    cell = np.zeros(n, np.int64)
    for c in range(CLASSES):
        mine = np.flatnonzero(of_class == c)  # most frequent first
        member = np.full(len(mine), MEMBERS - 1)
        member[:OWN] = np.arange(len(mine[:OWN]))
        if len(mine) > OWN:
            member[OWN:] = OWN + _groups(x[mine[OWN:]], weight[mine[OWN:]], MEMBERS - OWN - 1, 10)
        cell[mine] = c * MEMBERS + member
    seen = np.zeros((LETTERS, CLASSES))
    rows, first = _letters(frequent[:n])
    owner = np.repeat(np.arange(n), np.diff(np.append(first, len(rows))))
    np.add.at(seen, (rows, of_class[owner]), np.sqrt(weight)[owner])
    prior = seen.sum(0) / seen.sum()
    votes = np.log((seen + prior) / (seen.sum(1, keepdims=True) + 1)).astype(np.float32) - np.log(np.maximum(prior, 1e-9)).astype(np.float32)
    return Cells(dict(zip(frequent[:n], cell.tolist(), strict=True)), votes, frequent)


# ---- features and weights ----


def _word_hashes(words: list[bytes]) -> np.ndarray:
    from xxhash import xxh3_64_intdigest

    return np.fromiter(map(xxh3_64_intdigest, words), np.uint64, len(words))


def contexts(t: Tokens, cells: np.ndarray, hashes: np.ndarray | None = None) -> np.ndarray:
    """32-bit hashes of each token's features, from the cells and hashes of all numbers in t: the classes of the three
    words before, the word before, the two before, and the one before that alone (a skip)."""
    place = np.arange(len(t.at)) - np.repeat(np.cumsum(t.counts) - t.counts, t.counts)
    h = (_word_hashes(t.words) if hashes is None else hashes)[t.at]
    c = (cells // MEMBERS).astype(np.uint64)[t.at]

    def before(x: np.ndarray, k: int, first) -> np.ndarray:
        out = np.empty_like(x)
        out[k:] = x[:-k] if len(x) > k else x[:0]
        out[place < k] = first
        return out

    one, two = (before(h, k, BEGIN) for k in (1, 2))
    classes = [before(c, k, np.uint64(CLASSES)) for k in (1, 2, 3)]
    odd = np.uint64(0x9E3779B97F4A7C15)
    mixed = [classes[0] | classes[1] << np.uint64(8) | classes[2] << np.uint64(16), one ^ np.uint64(1), one * odd + two, two ^ np.uint64(3)]
    return np.stack([(mix64(x + np.uint64(i * 0xE7037ED1A0B428DB % (1 << 64))) >> np.uint64(32)).astype(np.uint32) for i, x in enumerate(mixed)], 1)


def table_bits(tokens_seen: int) -> int:
    """Bits of a slot's number: slots grow with the square root of the tokens."""
    return max(LEAST_BITS, ceil(log2(max(tokens_seen, 2)) / 2) + 3)


class Weights:
    """Logits of the classes (first half as many rows as the rest), and of the cells of each class, by slot."""

    def __init__(self, bits: int, flat: np.ndarray | None = None):
        self.bits = bits
        self.flat = np.zeros((3 << bits, CLASSES), np.float32) if flat is None else flat
        self.classes, self.members = self.flat[: 1 << bits], self.flat[1 << bits :]

    def slots(self, features: np.ndarray, classes: np.ndarray) -> tuple[np.ndarray, np.ndarray]:
        of_class = features[:, FOR_CLASS] >> np.uint32(32 - self.bits)
        mixed = (features[:, FOR_CELL] ^ (classes.astype(np.uint32) * np.uint32(0x9E3779B1))[:, None]) * np.uint32(0x85EBCA6B)
        return of_class, mixed >> np.uint32(31 - self.bits)


def _softmax(w: np.ndarray, slots: np.ndarray) -> np.ndarray:
    slots = np.ascontiguousarray(slots.T)
    z = w.take(slots[0], 0)
    for s in slots[1:]:
        z += w.take(s, 0)
    np.clip(z, -40, 40, out=z)  # instead of a maximum of each row, which takes longer than the rest
    np.exp(z, out=z)
    z /= (z @ np.ones(z.shape[1], z.dtype))[:, None]
    return z


def _sums(rows: np.ndarray, slots: np.ndarray, n: int) -> np.ndarray:
    """(n, columns): for each slot the sum of the rows that have it in any of slots' columns."""
    width, flat = rows.shape[1], slots.T.ravel()
    at, of = np.arange(len(flat)), np.tile(np.arange(len(rows)), slots.shape[1])
    last = np.full(n, -1)
    last[flat] = at
    out = rows.take(of[last], 0)  # one row of each slot; the others are added
    out[last < 0] = 0
    more = np.flatnonzero(last[flat] != at)
    np.add.at(out.reshape(-1), (flat[more].astype(np.int64)[:, None] * width + np.arange(width)).ravel(), rows.take(of[more], 0).ravel())
    return out


def _distinct(slots: np.ndarray, place: np.ndarray) -> tuple[np.ndarray, np.ndarray]:
    """(the different slots, slots numbered by their place among these), in time by the size of slots. place:
    room for a number of each slot of the table."""
    flat = slots.ravel()
    at = np.arange(len(flat), dtype=place.dtype)
    place[flat] = at
    used = flat[place[flat] == at].astype(np.intp)
    place[used] = at[: len(used)]
    return used, place[flat].reshape(slots.shape)


def log10_cells(w: Weights, features: np.ndarray, cells: np.ndarray) -> np.ndarray:
    """log10 P(class | context) P(cell | class, context) of each token."""
    out = np.empty(len(cells))
    for i in range(0, len(cells), STEP):
        c, m = cells[i : i + STEP] // MEMBERS, cells[i : i + STEP] % MEMBERS
        s, t = w.slots(features[i : i + STEP], c)
        rows = np.arange(len(c))
        out[i : i + STEP] = np.log10(np.maximum(_softmax(w.classes, s)[rows, c], 1e-30)) + np.log10(np.maximum(_softmax(w.members, t)[rows, m], 1e-30))
    return out


class Steps:
    """What a task keeps of each slot while it steps: the sum of squared gradients, how often it was touched,
    and room for a number."""

    def __init__(self, n: int):
        self.seen, self.touched, self.place = np.zeros(n, np.float32), np.zeros(n, np.int64), np.empty(n, np.int32)


def _descend(w: np.ndarray, steps: Steps, slots: np.ndarray, target: np.ndarray, rate: float) -> None:
    """One step on w, with step sizes that shrink as a slot's squared gradients add up; only the slots that
    are in the batch are looked at, whatever the table's size."""
    g = _softmax(w, slots)
    g[np.arange(len(target)), target] -= 1
    used, mine = _distinct(slots, steps.place)
    total = _sums(g, mine, len(used))
    steps.touched[used] += np.bincount(mine.ravel(), minlength=len(used))
    seen = steps.seen[used] + np.einsum("ij,ij->i", total, total) / total.shape[1]
    steps.seen[used] = seen
    total *= (-rate / np.sqrt(seen + 1e-6))[:, None]
    total += w.take(used, 0)
    whole = np.dtype((np.void, w.itemsize * w.shape[1]))  # rows are copied as one item each, several times faster
    w.view(whole)[used, 0] = total.view(whole)[:, 0]


def _train(start: Broadcast, bits: int, cells: Cells, rate: float):
    """(part, data): each task's changes and how often it has touched each slot, a part at a time."""

    def run(batches: Iterator[pa.RecordBatch]) -> Iterator[pa.RecordBatch]:
        w = Weights(bits, start.value.copy())
        classes, members = Steps(1 << bits), Steps(2 << bits)
        number = Numbers(cells.frequent)
        for texts, _ in _blocks(batches):
            t = number(texts)
            own, hashes = cells.of(t)
            f, b = contexts(t, own, hashes), own[t.at]
            for i in range(0, len(b), STEP):
                c, m = b[i : i + STEP] // MEMBERS, b[i : i + STEP] % MEMBERS
                s, u = w.slots(f[i : i + STEP], c)
                _descend(w.classes, classes, s, c, rate)
                _descend(w.members, members, u, m, rate)
        touched = np.concatenate([classes.touched, members.touched])
        if touched.any():
            for part, (x, y, n) in enumerate(zip(*(np.array_split(a, PARTS) for a in (w.flat, start.value, touched)), strict=True)):
                steps = np.clip(np.rint((x - y) * UNIT), -32_767, 32_767).astype(np.int16)
                yield pa.RecordBatch.from_arrays([pa.array([part], pa.int32()), pa.array([_pack(steps, n)], pa.binary())], ["part", "data"])

    return run


def _pack(steps: np.ndarray, touched: np.ndarray) -> bytes:
    """The slots that were touched, how often, and their changes."""
    i = np.flatnonzero(touched)
    return len(touched).to_bytes(4, "little") + len(i).to_bytes(4, "little") + i.astype("<u4").tobytes() + touched[i].astype("<i8").tobytes() + steps[i].tobytes()


def _average(batches: Iterator[pa.RecordBatch]) -> Iterator[pa.RecordBatch]:
    """The mean change of each part's slots over the touches of the tasks; one message is held at a time."""
    found: dict[int, tuple[np.ndarray, np.ndarray]] = {}
    for b in batches:
        for part, data in zip(b.column(0).to_pylist(), b.column(1), strict=True):
            data = data.as_py()
            size, n = (int.from_bytes(data[i : i + 4], "little") for i in (0, 4))
            i, k = np.frombuffer(data, "<u4", n, 8), np.frombuffer(data, "<i8", n, 8 + 4 * n)
            steps = np.frombuffer(data, "<i2", n * CLASSES, 8 + 12 * n).reshape(n, CLASSES)
            total, touches = found.setdefault(part, (np.zeros((size, CLASSES), np.int64), np.zeros(size, np.int64)))
            total[i] += steps * k[:, None]
            touches[i] += k
    for part, (total, touches) in found.items():
        mean = total / (np.maximum(touches, 1)[:, None] * float(UNIT))
        yield pa.RecordBatch.from_arrays([pa.array([part], pa.int32()), pa.array([mean.astype(np.float32).tobytes()], pa.binary())], ["part", "change"])


def train(docs: DataFrame, cells: Cells, bits: int, rounds: int = 2, rate: float = 0.1, text_col: str = "text") -> Weights:
    """Trains on all texts of docs, each in one of the rounds, in a few tasks for each core, which bounds
    what the tasks send. Which texts share a task shows in the weights: with other file splits or cores
    they differ a little."""
    w = Weights(bits)
    spark = docs.sparkSession
    keyed = docs.select(F.col(text_col).alias("text"), F.pmod(F.xxhash64(F.lit(1), F.col(text_col)), F.lit(rounds)).alias("round"))
    keyed = keyed.coalesce(WAVES * spark.sparkContext.defaultParallelism)
    at_once = max(1, PARTS * TAKEN // w.flat.nbytes)
    for r in range(rounds):
        start = spark.sparkContext.broadcast(w.flat)
        sent = keyed.where(F.col("round") == r).select("text").mapInArrow(_train(start, bits, cells, rate), "part int, data binary")
        mean = materialise(sent.repartition(PARTS, "part").mapInArrow(_average, "part int, change binary"), "changes")
        for first in range(0, PARTS, at_once):
            for x in mean.where(F.col("part").between(first, first + at_once - 1)).collect():
                np.array_split(w.flat, PARTS)[x.part][:] += np.frombuffer(x.change, np.float32).reshape(-1, CLASSES)
        start.unpersist()
        discard(mean)
    return w


# ---- scores ----


SCORED = "uid long, doc_id {kind}, held_out boolean, n_tokens long, n_known long, base double, score double, rare array<binary>, times array<int>, cells array<int>"


def _score(weights: Broadcast, bits: int, cells: Cells, counts: np.ndarray, whole: float, of_cell: np.ndarray, kind: pa.DataType):
    """Everything but the rare words' counts: these are listed for a join."""

    def run(batches: Iterator[pa.RecordBatch]) -> Iterator[pa.RecordBatch]:
        from pyspark import TaskContext

        w = Weights(bits, weights.value)
        number, known = Numbers(cells.frequent), len(cells.frequent)
        uid = TaskContext.get().partitionId() << 40
        for texts, others in _blocks(batches):
            t = number(texts)
            own, hashes = cells.of(t)
            c = np.concatenate([counts, np.full(len(t.words), -1)])
            n = len(t.counts)
            doc = np.repeat(np.arange(n), t.counts)
            score = log10_cells(w, contexts(t, own, hashes), own[t.at])
            found = c >= 0
            base = np.where(found, np.log10((np.maximum(c, 0) + 1) / whole), 0)
            share = np.where(found, np.log10((np.maximum(c, 0) + 1) / of_cell[own]), 0)
            score += share[t.at]
            rest = np.flatnonzero(~found[t.at])
            key, times = np.unique(doc[rest] * len(c) + t.at[rest], return_counts=True)
            d, word = key // max(len(c), 1), key % max(len(c), 1)
            cuts = pa.array(np.searchsorted(d, np.arange(n + 1)).astype(np.int32))
            yield pa.RecordBatch.from_arrays(
                [
                    pa.array(np.arange(uid, uid + n), pa.int64()),
                    pa.array([x[0] for x in others], kind),
                    pa.array([x[1] for x in others], pa.bool_()),
                    pa.array(t.counts, pa.int64()),
                    pa.array(np.bincount(doc, found[t.at], n).astype(np.int64), pa.int64()),
                    pa.array(np.bincount(doc, base[t.at], n), pa.float64()),
                    pa.array(np.bincount(doc, score, n), pa.float64()),
                    pa.ListArray.from_arrays(cuts, pa.array([t.words[i - known] for i in word.tolist()], pa.binary())),
                    pa.ListArray.from_arrays(cuts, pa.array(times.astype(np.int32), pa.int32())),
                    pa.ListArray.from_arrays(cuts, pa.array(own[word].astype(np.int32), pa.int32())),
                ],
                ["uid", "doc_id", "held_out", "n_tokens", "n_known", "base", "score", "rare", "times", "cells"],
            )
            uid += n

    return run


def cell_totals(counts: DataFrame, cells: Cells) -> np.ndarray:
    """Of each cell its count, words, and one for an unknown word."""

    def run(batches: Iterator[pa.RecordBatch]) -> Iterator[pa.RecordBatch]:
        total = np.zeros(CELLS, np.int64)
        for batch in batches:
            if batch.num_rows:
                np.add.at(total, cells.find(batch.column(0).to_pylist()), batch.column(1).to_numpy(zero_copy_only=False) + 1)
        yield pa.RecordBatch.from_arrays([pa.array(range(CELLS), pa.int32()), pa.array(total, pa.int64())], ["b", "n"])

    out = np.ones(CELLS)
    for r in counts.select("w", "c").mapInArrow(run, "b int, n long").groupBy("b").agg(F.sum("n").alias("n")).collect():
        out[r.b] += r.n
    return out


def score_documents(docs: DataFrame, held_out: Column | None = None, rounds: int = 2, rate: float = 0.1, frequent: int = FREQUENT, text_col: str = "text", id_col: str = "doc_id") -> DataFrame:
    """One row per row of docs: doc_id, held_out, n_tokens, n_known, train_tokens, base_score (add-one
    unigrams) and score (the model's), as log10 probabilities of the whole text.

    Counts, classes and weights come from all rows that are not held out (default: CRC-32 of the id as
    text, modulo 7, is 2; a null id counts as an empty string, and ids may have any type). The counts of
    frequent words, a bounded table, go to the tasks; those of all others are joined by their bytes. Null
    text counts as empty, and has its end as the only token; equal rows get equal scores; long texts are
    scored as a whole; other columns are not looked at, whatever their names; an empty table gives none.
    base_score is the same in every run; score depends a little on how rows are dealt to tasks (train).
    """
    if held_out is None:
        held_out = F.pmod(F.crc32(F.coalesce(F.col(id_col).cast("string"), F.lit(""))), F.lit(7)) == 2
    rows = docs.select(F.col(text_col).alias("text"), F.col(id_col).alias("doc_id"), F.coalesce(held_out, F.lit(False)).alias("held_out"))
    learned = rows.where(~F.col("held_out")).select("text")
    counts = word_counts(learned)
    n, v = counts.agg(F.coalesce(F.sum("c"), F.lit(0)), F.count(F.lit(1))).first()
    top, top_c = frequent_words(counts, frequent)
    cells = learn_cells(learned, top, top_c)
    of_cell = cell_totals(counts, cells)
    w = train(learned, cells, table_bits(n), rounds, rate)

    whole = float(n + v + 1)
    field = docs.schema[id_col].dataType
    weights = docs.sparkSession.sparkContext.broadcast(w.flat)
    scored = rows.mapInArrow(_score(weights, w.bits, cells, top_c, whole, of_cell, to_arrow_type(field)), SCORED.format(kind=field.simpleString()))
    scored = materialise(scored, "scored")
    weights.unpersist()

    rare = scored.select("uid", F.explode(F.arrays_zip("rare", "times", "cells")).alias("x")).select("uid", F.col("x.rare").alias("w"), F.col("x.times").alias("times"), F.col("x.cells").alias("cell"))
    joined = rare.join(counts, "w", "left").select("uid", "times", "cell", F.coalesce("c", F.lit(0)).alias("c"))
    logs = joined.mapInArrow(_rare(whole, of_cell), "uid long, n_known long, base double, score double")
    sums = logs.groupBy("uid").agg(F.sum("n_known").alias("k"), F.sum("base").alias("b"), F.sum("score").alias("s"))
    out = scored.drop("rare", "times", "cells").join(sums, "uid", "left")
    zero = F.lit(0.0)
    return out.select(
        "doc_id",
        "held_out",
        "n_tokens",
        (F.col("n_known") + F.coalesce("k", F.lit(0).cast("long"))).alias("n_known"),
        F.lit(n).cast("long").alias("train_tokens"),
        (F.col("base") + F.coalesce("b", zero)).alias("base_score"),
        (F.col("score") + F.coalesce("s", zero)).alias("score"),
    )


def _rare(whole: float, of_cell: np.ndarray):
    def run(batches: Iterator[pa.RecordBatch]) -> Iterator[pa.RecordBatch]:
        for batch in batches:
            if not batch.num_rows:
                continue
            uid, times, cell, c = (batch.column(i).to_numpy(zero_copy_only=False) for i in range(4))
            base = times * np.log10((c + 1) / whole)
            score = times * np.log10((c + 1) / of_cell[cell])
            # a row per document and batch, not per word
            u, i = np.unique(uid, return_inverse=True)
            yield pa.RecordBatch.from_arrays([pa.array(u, pa.int64()), pa.array(np.bincount(i, times * (c > 0), len(u)).astype(np.int64), pa.int64()), pa.array(np.bincount(i, base, len(u)), pa.float64()), pa.array(np.bincount(i, score, len(u)), pa.float64())], ["uid", "n_known", "base", "score"])

    return run
