"""Language-model scores by a hashed maximum-entropy model whose softmax is factored along a tree of all words.

Tokens are lower-cased words and one end per text. Every token has a path of digits: the most frequent ones two digits by
rank; the other common ones (a share of 1/``HEAD`` or more) a leaf of their own in a subtree by rank; all the rest a leaf by their
crc32 in a second subtree, whose depth grows with the distinct words up to ``DEEPEST``. The words of a leaf split its share by their
training counts, with one unseen word a leaf, so each text has a proper probability. Features of a position are a bias, the last word, the
last two, and two skips, of any words; hashed with the node of the path, each names one row of weights, and the number of
rows grows with the distinct words.

A digit is decided by up to 31 yes-or-no decisions, each a cell of the weight rows: by Huffman codes of the training counts
on the two upper levels, bit by bit below them. A decision's log odds are the sum of its node's bias and of one weight a feature.

Training: synchronous updates over all training rows, each of which moves every weight by ``RATE`` times the log ratios of
observed to expected yes and no answers. The observed ones are counted once. The first update starts from biases alone, whose
expectations are known in closed form (rows belong to one node each, a band of them, in which features are hashed). Each of the
next ``ROUNDS`` updates takes a pass over all training rows that adds up what the model of that moment, all its features
together, expects in every cell. ``PRIOR`` answers at the biases' shares are added to the observed ones and as many at
the cell's own share to the expected ones, so the updates tend to the maximum of the penalised likelihood, not past it. All sums
are of whole numbers, so the result depends on the rows and not on their partitions. Texts are turned into codes once, which
all passes read. Counts of all words stay in a table and meet the scored texts by a join; the counts of common words, which would
be hot keys, go to every task and these words don't enter that join. The driver keeps the sums of cells in compressed blocks and
opens one at a time; only the weights are whole there, in half precision, as they are sent.

Bounds: a level has at most 2^``MOST`` weight rows and there are at most 32^``DEEPEST`` leaves of rare words (more words share rows
and leaves, whose counts stay apart in the table of counts), which bounds what is sent to tasks and to the driver.
Defined cases: null and empty text is its end alone; no training rows: flat weights, N = 0; repeated rows repeat.
"""

from __future__ import annotations

import heapq
import uuid
import zlib
from collections import Counter
from dataclasses import dataclass
from itertools import islice

import numpy as np
import pyarrow as pa
from pyspark.sql import DataFrame
from pyspark.sql import functions as F

from . import common

CLASSES = MEMBERS = 32
OTHER, END, COMMON = 0, 1, 2
SLOTS = CLASSES * MEMBERS - 3
#: Damping of the features' updates, the count added to observed and expected, and the updates by the model's own expectations.
RATE, PRIOR, ROUNDS = 0.45, 12.0, 1
#: Whole parts in which an expected answer is counted, and tokens after which a task sends its counts and starts anew.
PARTS, FULL = 16, 1 << 25
#: A worker's weights are whole numbers of 1/STEPS.
STEPS = 2048
#: Mark of the code of a word outside the head.
RARE = 1 << 31
#: Largest number of weight rows of a level, in bits.
MOST = 17
#: Digits under COMMON and OTHER at most: the nodes of every level then fit its 2^MOST weight rows, whatever the words.
DEEPEST = 4
#: Tokens of a training task at least, so that what tasks send stays in proportion to the tokens.
TASK_TOKENS = 1 << 24
#: Positions handled at once, so that their weights stay in the processor's cache.
CHUNK = 8192
#: Weight rows in a block of counts.
BLOCK = 1 << 12
#: Words with a share of all training tokens of 1/HEAD or more, thus at most HEAD words, have their counts sent to every task.
HEAD = 1 << 17
#: Distinct words that a counting task holds at once, and counted words of a partition up to which a join by hash is made.
HELD, BUILT = 1 << 19, 1 << 20
END_TOKEN = "\n"  # no word has white space


def _count(batches):
    """The words of a task's texts with their numbers, in parts if there are many."""
    seen: Counter = Counter()
    for batch in common.slices(batches, 200):
        for raw in common.as_bytes(batch.column(0)):
            seen.update(raw.lower().split())
        seen[END_TOKEN.encode()] += batch.num_rows
        if len(seen) > HELD:
            yield from _pairs(seen)
            seen.clear()
    yield from _pairs(seen)
    del seen
    common.release()


def _pairs(seen: Counter):
    words = iter(seen.items())
    while part := list(islice(words, 1 << 16)):
        w, c = zip(*part)
        yield pa.record_batch([pa.array(w, pa.binary()).cast(pa.string()), pa.array(c, pa.int64())], names=["w", "c"])


def count_tokens(docs: DataFrame) -> DataFrame:
    """(w, c) over all training rows; counts are combined before the shuffle."""
    train = docs.where(common.holdout("doc_id", 10) != 0)
    return train.select("text").mapInArrow(_count, "w string, c bigint").groupBy("w").agg(F.sum("c").alias("c"))


@dataclass(frozen=True)
class Layout:
    """Digits under COMMON and OTHER, and the weight rows of a level (in bits)."""

    common: int
    rare: int
    bits: int

    @staticmethod
    def of(commons: int, types: int) -> Layout:
        common = 1
        while common < DEEPEST and 32**common < commons:
            common += 1
        rare = 1
        while rare < DEEPEST and 32**rare * 32 < types:
            rare += 1
        return Layout(common, rare, min(MOST, max(16, (types // 2).bit_length())))

    @property
    def levels(self) -> int:
        return 2 + max(self.common, self.rare)

    def nodes(self, level: int) -> int:
        return (1, 32)[level] if level < 2 else 2 * 32 ** (level - 2)

    def band(self, level: int) -> int:
        """Weight rows of each node of a level, a power of two."""
        return max(1, (1 << self.bits) // self.nodes(level))

    def start(self, level: int) -> int:
        """First weight row of a level."""
        return sum(self.nodes(k) * self.band(k) for k in range(level))


def mix(x: np.ndarray) -> np.ndarray:
    x = (x ^ (x >> np.uint64(31))) * np.uint64(0x9E3779B97F4A7C15)
    return (x ^ (x >> np.uint64(29))) * np.uint64(0xBF58476D1CE4E5B9)


def contexts(words: np.ndarray, first: np.ndarray) -> np.ndarray:
    """Hash of every feature (rows) of every position; ``first`` marks texts' first tokens. Ends pad the left side."""

    def back(k):
        out = np.full(len(words), END, np.uint64)
        out[k:] = words[:-k] if len(words) > k else words[:0]
        for j in range(k):  # positions j after a text's start see nothing k back
            at = first + j
            out[at[at < len(words)]] = END
        return out

    p1, p2, p3 = back(1), back(2), back(3)
    codes = (p1, mix(p1) + p2, p2, mix(p1 + np.uint64(7)) + p3)
    return np.stack([mix(c + np.uint64((i + 1) << 40)) >> np.uint64(20) for i, c in enumerate(codes)]).astype(np.int64)


class Head(dict):
    """Codes of head words: rank + 1. Any other word's code is ``RARE`` and 31 bits of its crc32."""

    def __missing__(self, word: bytes) -> int:
        return RARE | zlib.crc32(word) >> 1


def encode(raws: list[bytes], head: Head) -> tuple[list[bytes], list[bytes]]:
    """The codes of each text's tokens, the end (0) included, and its words outside the head, repeats included, space-joined."""
    codes, rare = [], []
    for raw in raws:
        words = raw.lower().split()
        got = np.zeros(len(words) + 1, "<u4")
        got[:-1] = np.fromiter(map(head.__getitem__, words), "<u4", len(words))
        codes.append(got.tobytes())
        rare.append(b" ".join([words[i] for i in np.flatnonzero(got >= RARE).tolist()]))
    return codes, rare


class Texts:
    """A batch of texts' codes as ranks of head words (the end has rank -1, other words -2) and as paths. Paths and features are
    in the ``order`` of the paths, so that tokens of a node, whose weights lie together, follow each other."""

    def __init__(self, raws: list[bytes], layout: Layout):
        codes = np.frombuffer(b"".join(raws), "<u4").astype(np.int64)
        self.sizes = np.array([len(x) // 4 for x in raws], np.int64)
        self.first = np.cumsum(self.sizes) - self.sizes
        other, crc = codes >= RARE, codes - RARE
        self.ranks = np.where(other, -2, codes - 1)
        self.leaf = np.where(other, crc >> (31 - 5 * layout.rare), -1)
        slots = np.where(other, OTHER, np.where(self.ranks == -1, END, np.where(self.ranks < SLOTS, self.ranks + 3, COMMON)))
        words = np.where(other, crc + (1 << 33), self.ranks + 2).astype(np.uint64)  # an end is 1
        below = np.where(other, self.leaf, np.maximum(self.ranks - SLOTS, 0))
        path = (slots % CLASSES * MEMBERS + slots // CLASSES << 5 * DEEPEST) + below
        self.order = np.sort((path << 33) + np.arange(len(path))) & (1 << 33) - 1
        self.slots, self.below = slots[self.order], below[self.order]
        self.digits = np.where(self.slots == OTHER, layout.rare, np.where(self.slots == COMMON, layout.common, 0))
        self.features = np.take(contexts(words, self.first), self.order, axis=1)


def steps(t: Texts, part: slice, layout: Layout):
    """(level, positions, nodes, weight rows of their features, digits) along the paths of a part of the tokens."""
    features, slots, below, digits = t.features[:, part], t.slots[part], t.below[part], t.digits[part]
    for level in range(layout.levels):
        if level == 0:
            at, node, digit = np.arange(len(slots)), np.zeros_like(slots), slots % CLASSES
        elif level == 1:
            at, node, digit = np.arange(len(slots)), slots % CLASSES, slots // CLASSES  # frequent words lie in nodes apart
        else:
            at = np.flatnonzero(digits > level - 2)
            if not len(at):
                continue
            shift = 5 * (digits[at] - (level - 2) - 1)
            node, digit = (below[at] >> (shift + 5)) * 2 + (slots[at] == COMMON), below[at] >> shift & 31
        band = layout.band(level)
        yield level, at, node, (features[:, at] & (band - 1)) + (node * band + layout.start(level)), digit


def huffman(counts: np.ndarray) -> list[list[tuple[int, int]]]:
    """For each digit its yes-or-no decisions as (cell of the decision, answer); cells are numbered from 1."""
    heap = [(float(c), d, [d]) for d, c in enumerate(counts)]
    heapq.heapify(heap)
    paths: list[list[tuple[int, int]]] = [[] for _ in counts]
    for cell in range(1, len(counts)):
        (a, _, left), (b, _, right) = heapq.heappop(heap), heapq.heappop(heap)
        for bit, side in enumerate((left, right)):
            for d in side:
                paths[d].insert(0, (cell, bit))
        heapq.heappush(heap, (a + b, CLASSES + cell, left + right))
    return paths


class Decisions:
    """How a node's digit is decided in its row's cells: by Huffman codes on the two upper levels, bit by bit below them."""

    def __init__(self, slots: np.ndarray):
        table = slots.reshape(MEMBERS, CLASSES).T
        upper = [huffman(table.sum(1)), *map(huffman, table)]
        flat = [path for paths in upper for path in paths]
        self.size = np.array([len(x) for x in flat], np.int64)
        self.start = np.cumsum(self.size) - self.size
        self.cell, self.bit = (np.array([x[i] for path in flat for x in path], np.int64) for i in (0, 1))
        plain = [[((CLASSES + d) >> (5 - k), d >> (4 - k) & 1) for k in range(5)] for d in range(CLASSES)]
        self.masks = [self._masks(paths) for paths in (*upper, plain)]

    @staticmethod
    def _masks(paths) -> tuple[np.ndarray, np.ndarray]:
        """(digit, cell): whether the digit's path meets the cell, and whether it answers yes there."""
        meets, yes = np.zeros((2, CLASSES, CLASSES), np.float32)
        for d, path in enumerate(paths):
            for cell, bit in path:
                meets[d, cell], yes[d, cell] = 1, bit
        return meets, yes

    def counts(self, level: int, node: int, x: np.ndarray) -> tuple[np.ndarray, np.ndarray]:
        """(positions that meet each cell, those that answer yes) from rows of digit counts of a node (any node under level 1)."""
        meets, yes = self.masks[(0, 1 + node, -1)[min(level, 2)]]
        return x @ meets, x @ yes

    def of(self, level: int, node: np.ndarray, digit: np.ndarray):
        """(for each decision its position or None if each has five in rows, cell, answer, first decision of each position)."""
        if level > 1:
            return None, (CLASSES + digit) >> _FIVE, digit >> (_FIVE - 1) & 1, None
        key = (node + level) * CLASSES + digit
        size = self.size[key]
        which, first = np.repeat(np.arange(len(key)), size), np.cumsum(size) - size
        flat = np.arange(len(which)) + np.repeat(self.start[key] - first, size)
        return which, self.cell[flat], self.bit[flat], first


_FIVE = np.arange(5, 0, -1)[:, None]


def decided(t: Texts, part: slice, layout: Layout, plan: Decisions, w: np.ndarray, bias: list[np.ndarray]):
    """(level, positions, first decisions, cells of the weights by feature, answers, log odds of yes) of a part of the tokens.
    ``w`` has the cells in steps (``in_steps``)."""
    for level, at, node, rows, digit in steps(t, part, layout):
        which, cell, bit, first = plan.of(level, node, digit)
        if which is None:
            own, cells = node * CLASSES + cell, [r * CLASSES + cell for r in rows]
        else:
            own, cells = (node * CLASSES).take(which) + cell, [(r * CLASSES).take(which) + cell for r in rows]
        z = np.zeros(cell.shape, np.int32)
        for c in cells:
            z += w.take(c, mode="wrap")  # no cell is out of range
        z = z.astype(np.float32)
        z *= np.float32(1 / STEPS)
        z += bias[level].reshape(-1).take(own, mode="wrap")
        yield level, at, first, cells, bit, z


def _blocks(seen: np.ndarray):
    """The cells of whole rows in compressed blocks."""
    for at in range(0, len(seen), BLOCK * CLASSES):
        block = seen[at : at + BLOCK * CLASSES]
        if block.any():
            yield pa.record_batch([pa.array([at], pa.int64()), pa.array([zlib.compress(block.tobytes(), 1)], pa.binary())], names=["at", "cells"])


class Sums:
    """Added-up cells by weight rows, in compressed blocks of ``BLOCK`` rows; those without any count are left out."""

    def __init__(self, blocks: dict[int, bytes | pa.Buffer]):
        self.blocks = blocks

    def __getitem__(self, rows: slice) -> np.ndarray:
        """Rows of one block."""
        block, at = divmod(rows.start, BLOCK)
        packed = self.blocks.get(block * BLOCK * CLASSES)
        if packed is None:
            return np.zeros((rows.stop - rows.start, CLASSES), np.float32)
        return np.frombuffer(zlib.decompress(packed), "<f4").reshape(-1, CLASSES)[at : at + rows.stop - rows.start]


def _observe(layout):
    """The observed counts of the digits of every weight row."""

    def run(batches):
        _STEPPED.clear()  # an earlier model's table
        seen, held = np.zeros(layout.start(layout.levels) * CLASSES, np.uint32), 0
        for part in common.slices(batches, 200):
            t = Texts(part.column(0).to_pylist(), layout)
            for at in range(0, len(t.slots), CHUNK):
                for _, _, _, rows, digit in steps(t, slice(at, at + CHUNK), layout):
                    np.add.at(seen, (rows * CLASSES + digit).ravel(), np.uint32(1))
            held += len(t.slots)
            if held > FULL:
                yield from _blocks(seen)
                seen[:], held = 0, 0
        yield from _blocks(seen if held else seen[:0])

    return run


def _expect(layout, plan, sent):
    """The model's expected number of yes answers in every cell, in parts of 1/``PARTS``. A position's share is rounded up or
    down by a hash of its context, so that sums are whole, keep their mean, and depend on the rows alone."""

    def run(batches):
        w, bias = in_steps(sent.value)
        seen, held = np.zeros(w.size, np.uint32), 0
        for part in common.slices(batches, 200):
            t = Texts(part.column(0).to_pylist(), layout)
            chance = ((t.features[1] >> 20 & 4095) / np.float32(4096)).astype(np.float32)
            for at in range(0, len(t.slots), CHUNK):
                for _, pos, first, cells, _, z in decided(t, slice(at, at + CHUNK), layout, plan, w, bias):
                    up = chance[at : at + CHUNK][pos]
                    share = np.exp(np.negative(z, out=z), out=z)
                    share += 1
                    np.divide(np.float32(PARTS), share, out=share)
                    share += up if first is None else np.repeat(up, np.diff(first, append=z.shape[-1]))
                    share = share.astype(np.uint32).ravel()
                    for c in cells:
                        np.add.at(seen, c.ravel(), share)
            held += len(t.slots)
            if held > FULL:
                yield from _blocks(seen)
                seen[:], held = 0, 0
        yield from _blocks(seen if held else seen[:0])

    return run


def _add(batches):
    sums: dict[int, np.ndarray] = {}
    for batch in batches:
        for at, x in zip(batch.column(0).to_pylist(), batch.column(1).to_pylist()):
            x = np.frombuffer(zlib.decompress(x), "<u4").astype(np.int64)
            sums[at] = sums[at] + x if at in sums else x
    for at, x in sums.items():
        yield pa.record_batch([pa.array([at], pa.int64()), pa.array([zlib.compress(x.astype("<f4").tobytes(), 1)], pa.binary())], names=["at", "cells"])


def _sums(coded: DataFrame, run, tasks: int, cells: int) -> Sums:
    """The tasks' cells, added up. What was shuffled is deleted at once, not when the driver next collects garbage."""
    conf, clean = coded.sparkSession.conf, "spark.sql.classic.shuffleDependency.fileCleanup.enabled"
    before = conf.get(clean, "false")
    conf.set(clean, "true")
    try:
        parts = coded.select("codes").coalesce(tasks).mapInArrow(run, "at bigint, cells binary")
        table = parts.repartition(tasks, "at").mapInArrow(_add, "at bigint, cells binary").toArrow()
    finally:
        conf.set(clean, before)
    return Sums({at: x.as_buffer() for at, x in zip(table["at"].to_pylist(), table["cells"]) if at < cells})  # the collected bytes themselves


def _digits(counts: Sums, first: int, nodes: int, band: int) -> np.ndarray:
    """The numbers of each node's digits over its band of weight rows."""
    out = np.zeros((nodes, CLASSES))
    for row in range(0, nodes * band, BLOCK):
        x, node = counts[first + row : first + row + BLOCK], row // band
        if band >= BLOCK:
            out[node] += x.sum(0, dtype=np.float64)
        else:
            out[node : node + BLOCK // band] = x.reshape(-1, band, CLASSES).sum(1, dtype=np.float64)
    return out / 4  # four features count each position


def update(layout: Layout, plan: Decisions, w: np.ndarray, bias: list[np.ndarray], counts: Sums, expected: Sums | None, rate: float) -> float:
    """One update of all weights, by the log ratios of observed to expected yes and no answers of every cell. Without
    ``expected`` the model is flat: its biases are set to the nodes' own shares and give the expected counts. Returns the
    share of answers by which the expected counts missed the observed ones before."""
    missed = answers = 0.0
    prior = np.float32(PRIOR)
    for level in range(layout.levels):
        nodes, band, first = layout.nodes(level), layout.band(level), layout.start(level)
        if expected is None:
            digits = _digits(counts, first, nodes, band)
            sums = [plan.counts(level, i, digits[i : i + 1] if level == 1 else digits) for i in range(nodes if level == 1 else 1)]
            met, told = (np.concatenate(x) for x in zip(*sums))
            bias.append(np.log((told + 0.5) / (met - told + 0.5)).astype(np.float32))
        for row in range(0, nodes * band, min(BLOCK, band) if level == 1 else BLOCK):
            part = slice(first + row, first + min(nodes * band, row + (min(BLOCK, band) if level == 1 else BLOCK)))
            own = bias[level][np.arange(part.start - first, part.stop - first) // band]
            n, yes = plan.counts(level, row // band, counts[part])
            share = 1 / (1 + np.exp(-own))
            want = n * share if expected is None else expected[part] / np.float32(PARTS)
            missed, answers = missed + float(np.abs(yes - want).sum(dtype=np.float64)), answers + float(n.sum(dtype=np.float64))
            seen, want = yes + prior * share, want + prior / (1 + np.exp(-(w[part] + own)))
            w[part] += np.float32(rate) * np.log(seen * np.maximum(n + prior - want, np.float32(1e-3)) / (want * (n + prior - seen)))
    return missed / max(answers, 1)


def fit(coded: DataFrame, layout: Layout, plan: Decisions, total: int = 0) -> tuple[np.ndarray, list[np.ndarray]]:
    """(weights by row and cell in half precision, log odds of each node's cells by level) of a table with the training texts' ``codes``."""
    sc = coded.sparkSession.sparkContext
    tasks = max(sc.defaultParallelism, total // TASK_TOKENS)
    counts = _sums(coded, _observe(layout), tasks, layout.start(layout.levels) * CLASSES)
    w, bias = np.zeros((layout.start(layout.levels), CLASSES), np.float16), []
    update(layout, plan, w, bias, counts, None, RATE)
    for _ in range(ROUNDS):
        sent = sc.broadcast(pack(w, bias))
        common.release()
        expected = _sums(coded, _expect(layout, plan, sent), tasks, w.size)
        sent.destroy()
        del sent
        update(layout, plan, w, bias, counts, expected, RATE)
        del expected
    return w, bias


_STEPPED: dict[str, object] = {}


def pack(w: np.ndarray, bias: list[np.ndarray]) -> tuple:
    """The model as it is sent: half precision, compressed (rows never met are zeros)."""
    half = w.astype(np.float16, copy=False).reshape(-1)
    size = 1 << 20
    return uuid.uuid4().hex, len(half), [zlib.compress(half[at : at + size].tobytes(), 1) for at in range(0, len(half), size)], bias


def _opened(packed: tuple, into: np.ndarray, scale: int = 1) -> np.ndarray:
    """The sent cells, one block open at a time, so that only one copy is whole."""
    at, whole = 0, into.dtype.kind == "i"
    for block in packed[2]:
        part = np.frombuffer(zlib.decompress(block), np.float16).astype(np.float32)
        into[at : at + len(part)] = np.rint(np.clip(part * scale, -32767, 32767)) if whole else part
        at += len(part)
    return into


def unpack(packed: tuple) -> tuple[np.ndarray, list[np.ndarray]]:
    """The model as it was sent."""
    return _opened(packed, np.empty(packed[1], np.float32)).reshape(-1, CLASSES), packed[3]


def in_steps(packed: tuple) -> tuple[np.ndarray, list[np.ndarray]]:
    """Once per worker and model: the cells as small whole numbers of 1/``STEPS``, half the memory and as exact as they are sent."""
    name = packed[0]
    if _STEPPED.get("name") != name:
        _STEPPED.clear()
        _STEPPED.update(name=name, model=(_opened(packed, np.empty(packed[1], np.int16), STEPS), packed[3]))
    return _STEPPED["model"]


def log_shares(t: Texts, layout: Layout, plan: Decisions, w: np.ndarray, bias: list[np.ndarray]) -> np.ndarray:
    """Natural logarithm of the model's share of each token's leaf."""
    lm = np.zeros(len(t.slots))
    for at in range(0, len(t.slots), CHUNK):
        for _, pos, first, _, bit, z in decided(t, slice(at, at + CHUNK), layout, plan, w, bias):
            np.negative(z, out=z, where=bit == 1)
            x = np.exp(z, out=z)
            x += 1
            np.log(x, out=x)
            lm[at : at + CHUNK][pos] -= x.sum(0) if first is None else np.add.reduceat(x, first)
    out = np.empty_like(lm)
    out[t.order] = lm
    return out


def _encode(head: Head):
    """(doc_id, codes, rare): every text's codes and its words outside the head."""

    def run(batches):
        for batch in common.slices(batches, 200):
            codes, rare = encode(common.as_bytes(batch.column(1)), head)
            yield pa.record_batch([batch.column(0).cast(pa.int64()), pa.array(codes, pa.binary()), pa.array(rare, pa.binary()).cast(pa.string())], names=["doc_id", "codes", "rare"])

    return run


def _score(layout, plan, base, mass, seen_end, sent):
    """``base``: log10 share of each head word and, last, the end; ``mass``: log10 of the counts of each leaf of rare words."""
    out = pa.schema([("rid", pa.int64()), ("doc_id", pa.int64()), ("n_tokens", pa.int64()), ("n_head", pa.int64()), ("base_head", pa.float64()), ("lm", pa.float64())])

    def run(batches):
        w, bias = in_steps(sent.value)
        for batch in common.slices(batches, 200):
            t = Texts(batch.column(2).to_pylist(), layout)
            lm = log_shares(t, layout, plan, w, bias)
            known = t.ranks >= -1 if seen_end else t.ranks >= 0
            lm = lm / np.log(10) - np.where(t.leaf >= 0, mass[t.leaf], 0.0)
            sums = [np.add.reduceat(x, t.first) if len(t.first) else x for x in (lm, np.where(t.ranks >= -1, base[np.maximum(t.ranks, -1)], 0.0), known.astype(np.int64))]
            yield pa.record_batch([batch.column(0), batch.column(1), pa.array(t.sizes), pa.array(sums[2]), pa.array(sums[1]), pa.array(sums[0])], schema=out)

    return run


def score(docs: DataFrame) -> DataFrame:
    """(doc_id, held_out, n_tokens, n_known, train_tokens, base_score, score)."""
    docs = docs.select(F.col("doc_id").cast("long").alias("doc_id"), F.col("text").cast("string").alias("text"))
    counts = common.materialize(count_tokens(docs), "lm-counts")
    total, distinct = counts.agg(F.coalesce(F.sum("c"), F.lit(0)), F.count(F.lit(1))).first()
    top = counts.where((F.col("w") != END_TOKEN) & (F.col("c") * HEAD >= int(total))).toArrow().sort_by([("c", "descending"), ("w", "ascending")])
    ends = counts.where(F.col("w") == END_TOKEN).agg(F.coalesce(F.sum("c"), F.lit(0))).first()[0]
    head = Head({x: i + 1 for i, x in enumerate(common.as_bytes(top["w"].combine_chunks()))})
    seen = np.concatenate((top["c"].to_numpy(), [ends])).astype(np.float64)  # the end is last: rank -1
    whole = total + 0.1 * (distinct + 1)
    rest = counts.where((F.col("w") != END_TOKEN) & (F.col("c") * HEAD < int(total)))
    layout = Layout.of(len(head) - SLOTS, distinct)
    leaf = F.shiftrightunsigned(F.crc32(F.col("w").cast("binary")), 32 - 5 * layout.rare)
    leaves = rest.groupBy(leaf.alias("leaf")).agg((F.sum("c") + 0.1 * F.count(F.lit(1))).alias("mass")).toArrow()  # at most 32 ** layout.rare
    mass = np.full(32**layout.rare, 0.1)
    mass[leaves["leaf"].to_numpy().astype(np.int64)] += leaves["mass"].to_numpy().astype(np.float64)
    slots = np.zeros(CLASSES * MEMBERS)
    slots[:3] = max(0, int(total) - seen.sum()), ends, seen[SLOTS:-1].sum()
    slots[3 : 3 + len(seen[:-1][:SLOTS])] = seen[:-1][:SLOTS]
    plan = Decisions(slots)
    coded = docs.mapInArrow(_encode(head), "doc_id bigint, codes binary, rare string").withColumn("rid", F.monotonically_increasing_id())
    coded = common.materialize(coded, "lm-codes", compression="zstd")
    del head, top, leaves
    common.release()
    sent = docs.sparkSession.sparkContext.broadcast(pack(*fit(coded.where(common.holdout("doc_id", 10) != 0), layout, plan, int(total))))
    common.release()
    schema = "rid bigint, doc_id bigint, n_tokens bigint, n_head bigint, base_head double, lm double"
    rows = coded.select("rid", "doc_id", "codes").mapInArrow(_score(layout, plan, np.log10((seen + 0.1) / whole), np.log10(mass), ends > 0, sent), schema)
    small = distinct <= BUILT * int(docs.sparkSession.conf.get("spark.sql.shuffle.partitions"))  # a partition of the counts fits in memory
    each = coded.where(F.col("rare") != "").select("rid", F.explode(F.split("rare", " ")).alias("w")).join(counts.hint("shuffle_hash" if small else "merge"), "w", "left")
    c = F.coalesce("c", F.lit(0)) + 0.1
    per = each.groupBy("rid").agg(F.sum(F.log10(c / whole)).alias("b"), F.sum(F.log10(c)).alias("q"), F.count("c").alias("k"))
    zero = lambda x: F.coalesce(x, F.lit(0))
    return rows.join(per, "rid", "left").select(
        "doc_id", (common.holdout("doc_id", 10) == 0).alias("held_out"), "n_tokens", (F.col("n_head") + zero("k")).cast("long").alias("n_known"),
        F.lit(int(total)).cast("long").alias("train_tokens"), (F.col("base_head") + zero("b")).alias("base_score"), (F.col("lm") + zero("q")).alias("score"),
    )
