"""Language-model scoring by logistic context mixing over running text.

A text is its lower-cased words, each followed by a blank, and one end sign. Every byte is
a path of binary decisions in a Huffman tree of the bytes that follow the previous byte
in training (any tree gives a distribution over bytes; these take about three decisions
a byte where its bits would take eight).
Hashed-context predictors give a log-odds for every decision where it stands in the text:
the previous three and five bytes, blanks and earlier words included; the word
so far and, for a word's first ``PAIRED`` bytes, the previous word with it. They are combined with weights that a gate
chooses (how often the contexts have been seen), and with the text's own gains of the predictors, which start at 1 and are refined online after every block
of the text. A probability map, by log-odds, gives the final probability. The sum over a text is its log-probability; divided by its bytes it
gives bits per byte. No other column than the text and the id (for its fold) is read.

1. Counts: every training text is tallied whole into tables of two counts a slot. Slots
   number with the fourth root of the corpus. Each task adds up its own tables and sends
   them in segments, which are summed one by one; counts are integers, so nothing depends
   on how rows are dealt. Above 65,535 both counts of a slot are scaled alike. Contexts
   that share a row of slots add up, and so do their checks; a context whose check is far
   from the row's mean did not make most of its counts and gets no prediction from it.
2. Weights and map: every decision of every training text is met once more, with its own
   count taken out, and counted by its gate, its outcome and the classes of the three
   log-odds. Newton steps of the logistic loss, and the map, follow from these counts,
   again the same however rows are dealt.
3. Scores: tables of quantised log-odds are broadcast; blocks of many texts are predicted
   together, each text with its own gains.

Base: exact counts of every word by a pre-aggregated shuffle; the ``HEAD`` most frequent
ones (about 95 % of running words) are broadcast with their counts, hashes of all others
are joined to the word table.

Defined results: null texts are empty: one token, the end sign; rows that repeat an id
are scored alike; null ids are held out; without training documents N and V are 0, the
base score is that of the formula with V + 1 = 1, and predictors are uniform; extra
columns are ignored.
"""

from __future__ import annotations

import heapq
import itertools
from collections.abc import Iterator
from dataclasses import dataclass

import numpy as np
import pyarrow as pa
from pyspark import TaskContext
from pyspark.sql import DataFrame
from pyspark.sql import functions as F

from bicount.llm import bytescan as bs
from bicount.llm.labelled import held_out
from bicount.llm.store import arrow_rows, ship, stash

HEAD = 1 << 19
FOLDS = 10
#: Text whose distinct words are found together; bounds a worker's memory.
DISTINCT_BYTES = 16 << 20
END, BLANK = 0x0A, 0x20
ORDERS = (3, 5)
PREDICTORS = len(ORDERS) + 1
#: First bytes of a word whose context is the previous word, too; from then on the word so far tells more.
PAIRED = 2
#: log2 of the slots of each predictor for up to ``SMALL`` bytes of training text; a corpus sixteen times as large doubles them.
BITS = (20, 21, 21)
SMALL = 4 << 20
#: Nodes of a tree four levels deep lie together in a table, in this many slots.
NEST = 16
SEGMENT = 1 << 14
MOST = 65_535
PRIOR = 0.2
#: Steps of a quantised log-odds.
UNIT = 256
#: Classes of log-odds that weights are learnt from; the middle one is 0.
CLASSES = 21
#: Log-odds of the last class.
EXTENT = 8
#: Newton steps of the weights.
STEPS = 8
#: Bytes of a text's blocks: the first, and the largest; each is twice the one before.
BLOCK, BLOCK_MOST = 256, 8192
#: Bytes of many texts that are learnt from together, and that are predicted together.
TOGETHER, PREDICTED = 1 << 16, 1 << 17
#: Rows of an Arrow batch, and text whose contexts are formed at once, for learning and for scores; all bound a worker's memory beside its tables.
BATCH = 1000
CHUNK_BYTES, SCORED_BYTES = 1 << 18, 1 << 19
RATE, CALM, LEAST = 1.0, 64, 0.1
LEVELS = 49
#: Steps of mixed log-odds; half of mixed plus mapped ones looks up a decision's cost and the other branch's probability.
FINE = 64
#: Mixed log-odds are held within so many steps; outcome 1 is priced so many places after 0.
FAR, SIDE = 12 * FINE, 32 * FINE
#: Places of decisions, depth and place in the nest, that the probability map has cells for; learnt cells are alike at all of them.
PLACES = 32 * NEST
_MIX32 = np.uint32(0x9E3779B1)
_ODD = np.uint64(0x9E3779B97F4A7C15)

#: Classes of a row's count, by its log2: of the word so far, of five bytes, of three bytes.
SEEN = (np.array([0, 1, 1, 2, 2, 3, 3, 3, 4, 4, 4] + [5] * 5), np.array([0, 1, 1, 2, 2, 2] + [3] * 10), np.array([0, 0, 1, 1, 1] + [2] * 11))
GATES = 6 * 4 * 3
#: Checks lie near the ends of 0 to 255, so that rows shared by many contexts, whose checks average out, match none.
_CHECK = np.where(np.arange(256) < 128, np.arange(256) // 2, 128 + np.arange(256) // 2).astype(np.int16)
#: How far a row's mean check may be from a context's if that context made most of its counts.
NEAR = 12
_GATE = (SEEN[0][:, None, None] * 12 + SEEN[1][:, None] * 3 + SEEN[2]).astype(np.int64).ravel()


def _paths(counts: np.ndarray) -> list[str]:
    """Path of 0 and 1 to every byte in a Huffman tree."""
    counts = [int(c) for c in counts]
    floor = sum(counts) // 8192 + 1
    heap: list[tuple[int, int, list[int]]] = [(c + floor, b, [b]) for b, c in enumerate(counts)]
    heapq.heapify(heap)
    out = [""] * 256
    for made in itertools.count(256):
        if len(heap) == 1:
            return out
        a, b = heapq.heappop(heap), heapq.heappop(heap)
        for turn, (_, _, leaves) in (("0", a), ("1", b)):
            for leaf in leaves:
                out[leaf] = turn + out[leaf]
        heapq.heappush(heap, (a[0] + b[0], made, a[2] + b[2]))


class Scratch:
    """Arrays by name that are filled again and again: memory fetched anew for every step costs more than the step."""

    def __init__(self) -> None:
        self.made: dict[object, np.ndarray] = {}

    def __call__(self, name: object, n: int, kind: type) -> np.ndarray:
        if name not in self.made or len(self.made[name]) < n:
            self.made[name] = np.empty(max(n, TOGETHER), kind)
        return self.made[name][:n]

    def evenly(self, step: int, n: int) -> np.ndarray:
        """0, ``step``, twice ``step`` and so on."""
        if ("evenly", step) not in self.made or len(self.made["evenly", step]) < n:
            self.made["evenly", step] = np.arange(0, step * max(n, TOGETHER), step)
        return self.made["evenly", step][:n]

    def pick(self, name: object, table: np.ndarray, at: np.ndarray) -> np.ndarray:
        return table.take(at, out=self(name, len(at), table.dtype), mode="clip")  # places within the table; this mode does without a copy


@dataclass
class Tree:
    """Binary decisions of a byte after another: tables over (depth, previous byte * 256 + byte)."""

    size: np.ndarray  # decisions of each pair
    bit: np.ndarray
    local: np.ndarray  # place of the decision's node in its nest
    salt: np.ndarray  # (depth / 4, pair): which nest of a context holds the node
    step: np.ndarray  # (depth / 4, pair): place and, sixteen apart, bit of the nest's four decisions, a byte each
    side: np.ndarray  # likewise, sixteen bits each: where the decision's outcome is priced
    end: np.ndarray  # (depth / 4, pair): where in that nest the path ends or leaves it, 2 to 31

    @classmethod
    def of(cls, counts: np.ndarray) -> Tree:
        """A Huffman tree after every previous byte, from (256, 256) counts; every byte counts a little, so that no path is long."""
        anywhere = _paths(counts.sum(0))
        paths = [_paths(row) if row.any() else anywhere for row in counts]
        deep = max(len(path) for tree in paths for path in tree)
        size = np.array([len(path) for tree in paths for path in tree], np.uint8)
        bit, local, salt = np.zeros((deep, 1 << 16), np.int8), np.zeros((deep, 1 << 16), np.uint8), np.zeros((-(-deep // 4), 1 << 16), np.uint32)
        end = np.zeros(salt.shape, np.uint8)
        spread: dict[str, int] = {}
        for pair, path in enumerate(itertools.chain.from_iterable(paths)):
            for d, turn in enumerate(path):
                top = d - d % 4
                bit[d, pair] = turn == "1"
                local[d, pair] = int("1" + path[top:d], 2)
                if d == top:
                    start = "1" + path[:top]
                    if start not in spread:
                        spread[start] = int(bs.mix(np.array([int(start, 2)], np.uint64) * _ODD)[0] >> np.uint64(32))
                    salt[d // 4, pair] = spread[start]
                    end[d // 4, pair] = int("1" + path[top : top + 4], 2)
        nests = np.zeros((2, 4 * len(salt), 1 << 16), np.uint8)
        nests[0, :deep], nests[1, :deep] = local, bit
        local4, bit4 = (np.ascontiguousarray(x.reshape(-1, 4, 1 << 16).transpose(0, 2, 1)) for x in nests)
        side = bit4 * np.int16(SIDE) + np.int16(FAR)
        return cls(size, bit, local, salt, (local4 | bit4 << np.uint8(4)).view(np.uint32)[..., 0], side.view(np.uint64)[..., 0], end)

    def walk(self, pairs: np.ndarray, contexts: list[np.ndarray], bits: list[int], use: Scratch) -> Iterator[tuple[range, list[np.ndarray], list[np.ndarray], list[np.ndarray]]]:
        """Nest by nest of bytes, those with longer paths first: (its depths, the pairs that
        reach each of them, each predictor's rows of ``NEST`` slots, and what the contexts write there as their check)."""
        reach = len(pairs) - np.cumsum(np.bincount(self.size.take(pairs), minlength=len(self.bit) + 1))
        for top in range(0, len(self.bit), 4):
            depths = range(top, min(top + 4, len(self.bit)))
            here = [pairs[: reach[d]] for d in depths]
            n = len(here[0])
            if not n:
                return
            salt, rows, checks = use.pick("salt", self.salt[top // 4], here[0]), [], []
            for k, (context, b) in enumerate(zip(contexts, bits, strict=True)):
                row, check = row_of(context[:n], salt, b, use, k)
                checks.append(check)
                rows.append(row)
            yield depths, here, rows, checks

    def longest_first(self, pairs: np.ndarray) -> np.ndarray:
        return np.argsort(len(self.bit) - self.size.take(pairs), kind="stable")


@dataclass
class Stream:
    """Canonical bytes of several texts: words, a blank after each, an end sign after all."""

    data: np.ndarray
    off: np.ndarray  # of each text, with the total at the end
    start: np.ndarray  # of each word
    text: np.ndarray  # of each word
    n_words: np.ndarray
    word: np.ndarray  # hash of each word
    depth: np.ndarray | None = None  # of each byte in its word, once ``contexts`` are made
    pair: np.ndarray | None = None  # of each byte and the one before it, likewise
    prefix: np.ndarray | None = None  # running hash of ``data``

    @classmethod
    def of(cls, raw: np.ndarray, off: np.ndarray) -> Stream:
        low = raw + ((raw - np.uint8(65) < 26).view(np.uint8) << np.uint8(5))
        inked = (low != BLANK) & (low - np.uint8(9) > 4)
        s, e, n = bs.spans(inked, off)
        own, size = bs.owner(n), e - s
        total = np.bincount(own, weights=size, minlength=len(n)).astype(np.int64) + n + 1
        edge = np.concatenate([[0], np.cumsum(total)])
        before = np.cumsum(size) - size
        start = before + np.arange(len(s)) + own
        data = np.full(int(edge[-1]), BLANK, np.uint8)
        inside = np.ones(len(data), bool)
        inside[start + size] = inside[edge[1:] - 1] = False
        data[inside] = low[inked]
        data[edge[1:] - 1] = END
        prefix = bs.prefix_hash(data)
        return cls(data, edge, start, own, n, bs.span_hash(data, start, start + size, prefix), prefix=prefix)

    def contexts(self) -> list[np.ndarray]:
        """32-bit hash of every predictor's context, for every byte."""
        n, most = len(self.data), max(ORDERS)

        def short(h: np.ndarray) -> np.ndarray:
            h = h * _ODD
            h >>= np.uint64(32)
            return h.astype(np.uint32)

        # the bytes before each byte, the nearest one highest
        padded = np.full(n + 8, BLANK, np.uint8)
        padded[most : n + most] = self.data
        ctx = np.ndarray(n, "<u8", padded, 0, (1,)) & np.uint64((1 << 8 * most) - 1)
        for d in range(most):
            at = self.off[:-1] + d
            at = at[at < self.off[1:]]
            gone = np.uint64(8 * (most - d))
            ctx[at] = ctx[at] >> gone << gone | np.uint64(int.from_bytes(bytes([BLANK] * (most - d)), "little"))
        self.pair = (ctx >> np.uint64(8 * (most - 1))).astype(np.int64)
        self.pair <<= 8
        self.pair |= self.data
        out = [short((ctx >> np.uint64(8 * (most - k))) + np.uint64(k)) for k in ORDERS]
        # a word's bytes and its blank; the end sign is a word of its own without a beginning
        begins = np.empty(len(self.start) + len(self.off) - 1, np.int64)
        of_word = np.arange(len(self.start)) + self.text
        begins[of_word] = self.start
        begins[np.cumsum(self.n_words) + np.arange(len(self.n_words))] = self.off[1:] - 1
        size = np.diff(np.append(begins, n))
        self.depth = np.arange(n)
        self.depth -= np.repeat(begins, size)
        _, down = bs._power(n + 1)
        prefix = bs.prefix_hash(self.data) if self.prefix is None else self.prefix
        so_far = prefix[:n] - np.repeat(prefix[begins], size)
        so_far *= np.repeat(down[begins], size)
        so_far += self.depth.view(np.uint64)
        so_far ^= so_far >> np.uint64(29)
        out.append(short(so_far))
        hashes = np.zeros(len(begins) + 1, np.uint64)
        hashes[1 + of_word] = self.word  # after each text's words there is its end
        hashes = bs.mix(hashes[:-1])
        for d in range(PAIRED):
            long = size > d
            at = begins[long] + d
            paired = so_far[at] + hashes[long]
            paired ^= paired >> np.uint64(31)
            out[-1][at] = short(paired)
        return out


def bits_for(n_bytes: int) -> list[int]:
    more = max(0, round(np.log2(max(n_bytes, 1) / SMALL) / 4))
    return [min(31, b + more) for b in BITS]


def first_weights() -> np.ndarray:
    """(predictors, gates), for quantised log-odds: from the byte contexts to the words as these have been seen more."""
    word = (np.arange(GATES) // 12 / 5)[:, None]
    return ((1 - word) * np.array([0.5, 0.5, 0]) + word * np.array([0.05, 0.2, 0.75])).T.astype(np.float32) / np.float32(UNIT)


def first_map() -> np.ndarray:
    """(2, places, levels) counts that leave the log-odds as they are."""
    return np.tile(8 / (1 + np.exp(np.outer([1, -1], np.arange(LEVELS) / 2 - 12)))[:, None, :], (1, PLACES, 1))


def quantised(n0: np.ndarray, n1: np.ndarray, check: np.ndarray) -> np.ndarray:
    """Log-odds in steps and, in the last four bits, the log2 of the count; first in each row its ``check``."""
    odds = np.log((n1 + np.float32(PRIOR)) / (n0 + np.float32(PRIOR)))
    level = np.minimum(np.log2(n0 + n1 + np.float32(1)), 15).astype(np.int16)
    out = np.clip(np.rint(odds * UNIT), -2047, 2047).astype(np.int16) << 4 | level
    out[::NEST] = check
    return out


@dataclass
class Model:
    """``tables``: (2, slots) counts, or slots made from them for one use."""

    tree: Tree
    bits: list[int]
    tables: list[np.ndarray]
    weights: np.ndarray
    refine: np.ndarray  # log-odds in steps of 1 / ``FINE`` by place and level

    def __post_init__(self) -> None:
        self.gates = (self.weights * np.float32(FINE / 16)).take(_GATE, axis=1)  # by the three counts, for slots as they are, log-odds in steps of 1 / ``FINE``
        x = np.arange(-FAR, FAR + 1)
        final = (x + self.refine.take(place(x, 0, np.zeros(len(x), np.int64)))) / (2 * FINE)  # the map's cells are alike at all places
        #: Of outcomes, by mixed log-odds: cost and, as the imaginary part, what the probability misses.
        self.price = np.zeros(SIDE + 2 * FAR + 1, np.complex64)
        for at, sign in ((0, -1), (SIDE, 1)):
            self.price[at : at + len(x)] = np.log1p(np.exp(-sign * final)) + 1j * sign / (1 + np.exp(sign * final))

    @classmethod
    def fresh(cls, tree: Tree, bits: list[int], tables: list[np.ndarray]) -> Model:
        return cls(tree, bits, tables, first_weights(), cls.mapped(first_map()))

    @staticmethod
    def mapped(counts: np.ndarray) -> np.ndarray:
        return np.clip(np.rint(np.log(counts[1] / counts[0]) * FINE), -12 * FINE, 12 * FINE).astype(np.int64).ravel()

    def ready(self) -> Model:
        """For scoring: tables of quantised slots."""
        return Model(self.tree, self.bits, [quantised(*t.astype(np.float32), t[0, ::NEST]) for t in self.tables], self.weights, self.refine)

    def without_own(self) -> list[np.ndarray]:
        """For learning: (rows, 32) classes of log-odds, a decision's own count taken out, for decisions 0, then 1, such
        that the three tables' sum is the cell in ``outcomes``. A row's first slot holds its check and, from the ninth bit on, its
        share of the gate; one more row, for contexts without one of their own, is of class 0 throughout."""
        half, tables = CLASSES // 2, []
        for k, (t, gate) in enumerate(zip(self.tables, (SEEN[2], SEEN[1] * 3, SEEN[0] * 12), strict=True)):
            n0, n1 = t.astype(np.float32).reshape(2, -1, NEST)
            out = np.full((len(n0) + 1, 2, NEST), half, np.uint16)
            for bit, (own, other) in enumerate(((n0, n1), (n1, n0))):
                odds = np.log((other + np.float32(PRIOR)) / (np.maximum(own - 1, 0) + np.float32(PRIOR)))
                out[:-1, bit] = half + np.rint(np.clip(-odds if bit else odds, -EXTENT, EXTENT) * np.float32(half / EXTENT))
            out *= np.uint16(CLASSES ** (PREDICTORS - 1 - k))
            if not k:
                out[:, 1] += np.uint16(CLASSES**PREDICTORS)
            out[:-1, 0, 0] = t[0, ::NEST] | gate.astype(np.uint16)[np.minimum(np.log2(np.maximum(n0[:, 1] + n1[:, 1], 1)), 15).astype(np.int64)] << 8
            tables.append(out.ravel())
        return tables

    def log_probability(self, s: Stream, use: Scratch | None = None) -> np.ndarray:
        """Natural logarithm of each text's probability, its gains refined block by block."""
        contexts, use = s.contexts(), use or Scratch()
        n = len(s.off) - 1
        gains, out = np.ones((n, PREDICTORS), np.float32), np.zeros(n)
        begin, size = s.off[:-1].copy(), BLOCK
        todo = np.arange(n)
        while len(todo):
            length = np.minimum(s.off[todo + 1] - begin[todo], size)
            for i, j in groups(length, PREDICTED):
                out[todo[i:j]] += self._block(s, contexts, begin[todo[i:j]], length[i:j], gains, todo[i:j], use)
            begin[todo] += length
            todo = todo[begin[todo] < s.off[todo + 1]]
            size = min(size * 2, BLOCK_MOST)
        return out

    def _block(self, s: Stream, contexts: list[np.ndarray], begin: np.ndarray, length: np.ndarray, gains: np.ndarray, texts: np.ndarray, use: Scratch) -> np.ndarray:
        """Log-probabilities of one block of each of ``texts``, whose gains move on."""
        edge = np.cumsum(length) - length
        pick = np.arange(int(length.sum())) + np.repeat(begin - edge, length)
        order = self.tree.longest_first(s.pair.take(pick))
        pick = pick[order]
        own = np.repeat(texts, length)[order]
        gain = [gains[:, k].take(own) for k in range(PREDICTORS)]
        cost = np.zeros(len(pick), np.float32)
        slope = np.zeros((PREDICTORS, len(pick)), np.float32)
        nests = [t.reshape(-1, NEST) for t in self.tables]
        begins = use.evenly(NEST, len(pick))
        for depths, reach, rows, checks in self.tree.walk(s.pair.take(pick), [c.take(pick) for c in contexts], self.bits, use):
            n, nest = len(reach[0]), depths[0] // 4
            slots, trust, seen = [], [], use("seen", n, np.int16)
            seen.fill(0)
            for k, (t, row, check) in enumerate(zip(nests, rows, checks, strict=True)):
                slot = t.take(row, 0, out=use(("slots", k), n * NEST, np.int16).reshape(n, NEST), mode="clip")  # read once for its four decisions
                own = is_own(slot[:, 0], check)
                level = np.bitwise_and(slot[:, 1], 15, out=use("level", n, np.int16))  # of a nest's first decision
                level *= own
                level <<= 4 * k
                seen |= level
                slots.append(slot.reshape(-1))
                trust.append(own)
            gate = use("gate", n, np.int64)
            np.copyto(gate, seen)
            for k in range(PREDICTORS):
                w = use.pick(("weight", k), self.gates[k], gate)
                w *= trust[k]
                w *= gain[k][:n]
                trust[k] = w
            local = use.pick("step", self.tree.step[nest], reach[0]).view(np.uint8)
            local &= 15
            local, side = local.reshape(n, 4), use.pick("side", self.tree.side[nest], reach[0]).view(np.int16).reshape(n, 4)
            for d, byte in zip(depths, reach, strict=True):
                n = len(byte)
                x, at_x = use("x", n, np.float32), use("at_x", n, np.int64)
                spot = np.add(begins[:n], local[:n, d % 4], out=use("spot", n, np.int64))
                parts = []
                for k in range(PREDICTORS):
                    code = use.pick("code", slots[k], spot)
                    code &= -16
                    parts.append(np.multiply(trust[k][:n], code, out=use(("part", k), n, np.float32)))
                np.add(parts[0], parts[1], out=x)
                for part in parts[2:]:
                    x += part
                np.rint(x, out=x)
                np.clip(x, -FAR, FAR, out=x)
                steps = use("steps", n, np.int16)
                np.copyto(steps, x, casting="unsafe")
                steps += side[:n, d % 4]
                np.copyto(at_x, steps)
                price = use.pick("price", self.price, at_x)
                cost[:n] += price.real
                for k, part in enumerate(parts):
                    part *= price.imag
                    slope[k, :n] += part
        slope /= FINE
        back = np.empty_like(order)
        back[order] = np.arange(len(order))
        for k in range(PREDICTORS):
            now = gains[texts, k]
            gains[texts, k] = np.clip(now + np.float32(RATE) * np.add.reduceat(slope[k].take(back), edge) / now / (length + CALM).astype(np.float32), LEAST, 3)
        return -np.add.reduceat(cost.take(back).astype(np.float64), edge)


def row_of(context: np.ndarray, salt: np.ndarray, b: int, use: Scratch, name: object = None) -> tuple[np.ndarray, np.ndarray]:
    """(row, check) of contexts in a table of 2^b slots."""
    n = len(context)
    h = np.bitwise_xor(context, salt, out=use("hash", n, np.uint32))
    last, check, row = use("last", n, np.uint8), use(("check", name), n, np.int16), use(("row", name), n, np.int64)
    np.copyto(last, h, casting="unsafe")
    np.copyto(check, last)  # ``_CHECK`` of the last byte
    check >>= 1
    last &= 128
    check += last
    h *= _MIX32
    h >>= np.uint32(36 - b)
    np.copyto(row, h)
    return row, check


def is_own(mean: np.ndarray, check: np.ndarray) -> np.ndarray:
    """Whether the context made most of its row's counts."""
    other = mean - check
    np.abs(other, out=other)
    return other <= NEAR


def place(x: np.ndarray, depth: int, local: np.ndarray, out: np.ndarray | None = None) -> np.ndarray:
    """Cell of the probability map, from log-odds in steps of 1 / ``FINE``; ``local`` is spent."""
    level = np.add(x, FINE // 4, out=out)
    level >>= FINE.bit_length() - 2  # halves
    local *= LEVELS
    level += local
    level += depth * NEST * LEVELS + LEVELS // 2
    return level


def groups(length: np.ndarray, most: int) -> Iterator[tuple[int, int]]:
    """Runs of items whose lengths add up to about ``most``."""
    total = np.concatenate([[0], np.cumsum(length)])
    i = 0
    while i < len(length):
        j = max(i + 1, int(np.searchsorted(total, total[i] + most, side="right")) - 1)
        yield i, j
        i = j


def tally(tree: Tree, bits: list[int], s: Stream, into: list[np.ndarray], uses: np.ndarray | None = None, use: Scratch | None = None) -> None:
    """Add the texts' paths to (rows, 32) counts of their ends in each row, the first of which sums checks.

    Contexts within a word are the word's own: with ``uses``, the texts are single words,
    and these contexts are counted so many times; without, only those that go beyond it.
    """
    contexts, use = s.contexts(), use or Scratch()
    many = None if uses is None else np.repeat(uses, np.diff(s.off)).astype(np.uint32)
    for i in range(0, len(s.data), TOGETHER):
        depth, pairs = (x[i : i + TOGETHER] for x in (s.depth, s.pair))
        for k, (total, b) in enumerate(zip(into, bits, strict=True)):
            beyond = depth < (*ORDERS, PAIRED)[k]
            mine = np.flatnonzero(beyond if uses is None else ~beyond)
            pair = pairs.take(mine)
            for nest, (salt, end) in enumerate(zip(tree.salt, tree.end, strict=True)):
                if nest:
                    longer = np.flatnonzero(use.pick("size", tree.size, pair) > 4 * nest)
                    mine, pair = mine.take(longer), pair.take(longer)
                if not len(mine):
                    break
                row, check = row_of(use.pick("context", contexts[k][i : i + TOGETHER], mine), use.pick("salt", salt, pair), b, use)
                row <<= 5
                sums, n_each = use("sums", len(row), np.uint32), use("each", len(row), np.uint32)
                np.copyto(sums, check, casting="unsafe")
                if many is None:
                    n_each.fill(1)
                else:
                    many[i : i + TOGETHER].take(mine, out=n_each, mode="clip")
                    sums *= n_each
                np.add.at(total, row, sums)
                row += use.pick("end", end, pair)
                np.add.at(total, row, n_each)


def decisions(ends: np.ndarray) -> np.ndarray:
    """(2, slots) counts of decisions from (rows, 32) counts of path ends; the sums of checks stay in each row's first slot."""
    below = ends.copy()
    for half in (8, 4, 2):
        below[:, half : 2 * half] += below[:, 2 * half : 4 * half : 2] + below[:, 2 * half + 1 : 4 * half : 2]
    below[:, 1] = 0
    return below.reshape(-1, NEST, 2).transpose(2, 0, 1).reshape(2, -1)


def count_tables(rows: DataFrame, words: DataFrame, tree: Tree, bits: list[int], n_bytes: int) -> list[np.ndarray]:
    """(2, slots) counts of every predictor over all texts of (text), whose ``words`` are (word, c)."""
    spark = rows.sparkSession
    shared = spark.sparkContext.broadcast((tree, bits))

    def run(batches: Iterator[pa.RecordBatch], by_word: bool = False) -> Iterator[pa.RecordBatch]:
        tree, bits = shared.value
        sums, use = [np.zeros(2 << b, np.uint32) for b in bits], Scratch()
        for batch in batches:
            for i, j, data, off in bs.chunked(*bs.flat_bytes(batch.column(0)), size=CHUNK_BYTES):
                tally(tree, bits, Stream.of(data, off), sums, batch.column(1)[i:j].to_numpy() if by_word else None, use)
        for k, total in enumerate(sums):
            for seg in range(0, len(total) // 2, SEGMENT):
                part = total[2 * seg : 2 * (seg + SEGMENT)]
                if part.any():  # bytes by rank: the high ones are mostly 0 and vanish in the shuffle
                    ranks = np.ascontiguousarray(part.view(np.uint8).reshape(-1, 4).T)
                    blob = pa.Array.from_buffers(pa.binary(), 1, [None, pa.py_buffer(np.array([0, ranks.size], np.int32)), pa.py_buffer(ranks)])
                    yield pa.RecordBatch.from_arrays([pa.array([k], pa.int32()), pa.array([seg], pa.int64()), blob], names=["k", "seg", "blob"])

    def run_words(batches: Iterator[pa.RecordBatch]) -> Iterator[pa.RecordBatch]:
        return run(batches, True)

    def whole(key: tuple[int, int], total: np.ndarray) -> pa.RecordBatch:
        both = decisions(total.reshape(-1, 2 * NEST))
        check = both[0, ::NEST] // np.maximum(both[:, 1::NEST].sum(0), 1)  # a row's second slot holds its first decision
        fits = -(-both * MOST // np.maximum(both.max(0), MOST))
        fits[0, ::NEST] = check
        return pa.RecordBatch.from_arrays([pa.array([key[0]], pa.int32()), pa.array([key[1]], pa.int64()), pa.array([fits.astype(np.uint16).tobytes()], pa.binary())], names=["k", "seg", "blob"])

    def add(batches: Iterator[pa.RecordBatch]) -> Iterator[pa.RecordBatch]:
        """Sum rows of one segment after another."""
        key, total = None, None
        for batch in batches:
            for k, seg, blob in zip(*(batch.column(i).to_pylist() for i in range(3)), strict=True):
                part = np.ascontiguousarray(np.frombuffer(blob, np.uint8).reshape(4, -1).T).view(np.uint32).ravel().astype(np.int64)
                if key == (k, seg):
                    total += part
                    continue
                if key is not None:
                    yield whole(key, total)
                key, total = (k, seg), part
        if key is not None:
            yield whole(key, total)

    size = sum(8 << b for b in bits)
    tasks = max(spark.sparkContext.defaultParallelism, n_bytes // (8 * size))  # what a task sends is small beside what it reads
    schema = "k int, seg long, blob binary"
    sent = rows.coalesce(int(tasks)).mapInArrow(run, schema).unionByName(words.coalesce(int(-(-tasks // 4))).mapInArrow(run_words, schema))
    merged = sent.repartition(spark.sparkContext.defaultParallelism * 4, "k", "seg").sortWithinPartitions("k", "seg").mapInArrow(add, schema)
    out = [np.zeros((2, 1 << b), np.uint16) for b in bits]
    with arrow_rows(spark, BATCH):
        got = merged.toArrow()  # one row a segment of tables whose size is fixed by ``bits``
    for k, seg, blob in zip(got["k"].to_pylist(), got["seg"].to_pylist(), got["blob"], strict=True):
        part = np.frombuffer(blob.as_buffer(), np.uint16).reshape(2, -1)
        out[k][:, seg : seg + part.shape[1]] = part
    shared.unpersist()
    return out


def outcomes(rows: DataFrame, words: DataFrame, model: Model, n_bytes: int) -> np.ndarray:
    """(gates, 2, CLASSES, CLASSES, CLASSES) counts of all decisions of all texts of (text), by
    their gate, their outcome and the three predictors' classes with the decision's own count taken out.

    Bytes all of whose contexts lie within their word are met once in ``words``: (word, c), and counted so many times.
    """
    spark = rows.sparkSession
    shared = spark.sparkContext.broadcast((model.tree, model.bits, model.without_own()))
    wide = 2 * CLASSES**PREDICTORS

    def run(batches: Iterator[pa.RecordBatch], by_word: bool = False) -> Iterator[pa.RecordBatch]:
        tree, bits, tables = shared.value
        total = np.zeros(GATES * wide, np.int64)
        one, use = np.ones(TOGETHER, np.int64), Scratch()
        for batch in batches:
            for a, b, data, off in bs.chunked(*bs.flat_bytes(batch.column(0)), size=CHUNK_BYTES):
                s = Stream.of(data, off)
                contexts = s.contexts()
                within = s.depth >= max(*ORDERS, PAIRED)
                mine = np.flatnonzero(within if by_word else ~within)
                many = np.repeat(batch.column(1)[a:b].to_numpy(), np.diff(s.off)).take(mine) if by_word else None
                for i in range(0, len(mine), TOGETHER):
                    order = tree.longest_first(s.pair.take(mine[i : i + TOGETHER]))
                    n_each = one if many is None else many[i : i + TOGETHER].take(order)
                    order = mine[i : i + TOGETHER].take(order)
                    for depths, reach, rows, checks in tree.walk(s.pair.take(order), [c.take(order) for c in contexts], bits, use):
                        n = len(reach[0])
                        gate = use("gate", n, np.uint16)
                        gate.fill(0)
                        for t, row, check in zip(tables, rows, checks, strict=True):
                            row <<= 5
                            head = use.pick("head", t, row)
                            own = is_own(np.bitwise_and(head, 255, out=use("mean", n, np.uint16)).view(np.int16), check)
                            head >>= 8
                            head *= own
                            gate += head
                            np.copyto(row, len(t) - 2 * NEST, where=np.logical_not(own, out=own))
                        cell = np.multiply(gate, wide, out=use("cell", n, np.int64), dtype=np.int64)
                        steps = use.pick("step", tree.step[depths[0] // 4], reach[0]).view(np.uint8).reshape(n, 4)
                        for d, byte in zip(depths, reach, strict=True):
                            n = len(byte)
                            step, spot, found = use("step_d", n, np.int64), use("spot", n, np.int64), use("found", n, np.int64)
                            np.copyto(step, steps[:n, d % 4])
                            classes = use.pick("classes", tables[0], np.add(rows[0][:n], step, out=spot))
                            for t, row in zip(tables[1:], rows[1:], strict=True):
                                classes += use.pick("class", t, np.add(row[:n], step, out=spot))
                            np.add(cell[:n], classes, out=found)
                            np.add.at(total, found, n_each[:n])
        used = np.flatnonzero(total)
        for j in range(0, len(used), 1 << 16):
            part = used[j : j + (1 << 16)]
            yield pa.RecordBatch.from_arrays([pa.array(part.astype(np.int32)), pa.array(total[part])], names=["cell", "n"])

    def run_words(batches: Iterator[pa.RecordBatch]) -> Iterator[pa.RecordBatch]:
        return run(batches, True)

    tasks, schema = max(spark.sparkContext.defaultParallelism, n_bytes >> 30), "cell int, n long"
    sent = rows.coalesce(int(tasks)).mapInArrow(run, schema).unionByName(words.coalesce(int(-(-tasks // 4))).mapInArrow(run_words, schema))
    got = sent.groupBy("cell").agg(F.sum("n").alias("n")).toArrow()  # cells of a fixed table
    out = np.zeros(GATES * wide, np.int64)
    out[got["cell"].to_numpy()] = got["n"].to_numpy()
    shared.unpersist()
    return out.reshape(GATES, 2, *[CLASSES] * PREDICTORS)


def learn(found: np.ndarray) -> tuple[np.ndarray, np.ndarray]:
    """Weights by Newton steps of the logistic loss, and with them counts of the probability map, from ``outcomes``."""
    odds = (np.stack(np.meshgrid(*[np.arange(CLASSES) - CLASSES // 2] * PREDICTORS, indexing="ij")).reshape(PREDICTORS, -1) * (EXTENT * UNIT / (CLASSES // 2))).T
    weights, levels = first_weights().astype(np.float64), np.zeros((2, LEVELS))
    for g in range(GATES):
        zeros, ones = found[g].reshape(2, -1).astype(np.float64)
        used = np.flatnonzero(zeros + ones)
        if not len(used):
            continue
        x, n0, n1 = odds[used], zeros[used], ones[used]
        for _ in range(STEPS):
            p = 1 / (1 + np.exp(-np.clip(x @ weights[:, g], -12, 12)))
            curve = (x.T * ((n0 + n1) * p * (1 - p))) @ x + np.eye(PREDICTORS) * 10 * UNIT**2
            weights[:, g] += np.clip(np.linalg.solve(curve, x.T @ (n1 * (1 - p) - n0 * p)), -0.5 / UNIT, 0.5 / UNIT)
        at = place(np.rint(np.clip(x @ weights[:, g], -12, 12) * FINE).astype(np.int64), 0, np.zeros(len(used), np.int64))
        levels += [np.bincount(at, n, LEVELS) for n in (n0, n1)]
    return weights.astype(np.float32), first_map() + levels[:, None]


def word_table(docs: DataFrame) -> DataFrame:
    """(h, word, c, c_all) of every distinct word of (text, train): its uses in training and in all documents."""

    def run(batches: Iterator[pa.RecordBatch]) -> Iterator[pa.RecordBatch]:
        for batch in batches:
            train = batch.column(1).to_numpy(zero_copy_only=False)
            for first, last, data, off in bs.chunked(*bs.flat_bytes(batch.column(0)), size=DISTINCT_BYTES):
                keys, spots, uses = [], [], []
                for i, j, part, o in bs.chunked(data, off):
                    low = bs.LOWER[part]
                    s, e, n = bs.words(low, o)
                    keys.append(bs.span_hash(low, s, e))
                    spots.append(np.stack([s + off[i], e - s], 1).astype(np.int32 if len(data) < 1 << 31 else np.int64))
                    uses.append(np.repeat(train[first + i : first + j], n))
                key = np.concatenate(keys)
                order = np.argsort(key)
                key = key[order]
                at = np.flatnonzero(np.concatenate([np.ones(min(len(key), 1), bool), key[1:] != key[:-1]]))
                h, times = key[at], np.diff(at, append=len(key))
                c = np.diff(np.cumsum(np.concatenate(uses)[order], dtype=np.int64)[at + times - 1], prepend=0)
                spot = np.concatenate(spots)[order[at]].astype(np.int64)
                begin, size = spot[:, 0], spot[:, 1]
                edge = np.concatenate([[0], np.cumsum(size)])
                text = bs.LOWER[data[np.repeat(begin - edge[:-1], size) + np.arange(edge[-1])]]
                word = pa.LargeBinaryArray.from_buffers(pa.large_binary(), len(h), [None, pa.py_buffer(edge.tobytes()), pa.py_buffer(text.tobytes())]).cast(pa.binary())
                for k in range(0, len(h), 50_000):
                    p = slice(k, k + 50_000)
                    yield pa.RecordBatch.from_arrays([pa.array(h[p].view(np.int64)), word[p], pa.array(c[p]), pa.array(times[p].astype(np.int64))], names=["h", "word", "c", "c_all"])

    rows = docs.select("text", "train").mapInArrow(run, "h long, word binary, c long, c_all long")
    return rows.groupBy("h", "word").agg(F.sum("c").alias("c"), F.sum("c_all").alias("c_all"))


def most_frequent(table: DataFrame, count: str, bound: int) -> int:
    """Least count such that at most ``bound`` words have it or more."""
    step = F.floor(F.log2(F.col(count)) * 8)
    total, last = 0, 1 << 62
    for r in sorted(table.where(f"{count} > 0").groupBy(step.alias("s")).agg(F.count("*").alias("n"), F.min(count).alias("lo")).collect(), key=lambda r: -r["s"]):  # at most 8 * 63 rows
        total += r["n"]
        if total > bound:
            return last
        last = r["lo"]
    return 1


def pair_counts(table: DataFrame, n_docs: int) -> np.ndarray:
    """(256, 256) uses of every byte after every other in the canonical training texts, from the word table."""

    def run(batches: Iterator[pa.RecordBatch]) -> Iterator[pa.RecordBatch]:
        total = np.zeros(1 << 16, np.int64)
        for batch in batches:
            for i, j, data, off in bs.chunked(*bs.flat_bytes(batch.column(0).cast(pa.large_binary()))):
                uses = batch.column(1)[i:j].to_numpy()
                n = np.diff(off) + 1
                edge = np.cumsum(n)
                word = np.full(edge[-1], BLANK, np.int64)
                word[np.arange(len(data)) + np.repeat(np.arange(j - i), n - 1)] = data
                back = np.concatenate([[BLANK], word[:-1]])  # a word's last byte is the blank, as is what stands before the next
                total += np.bincount(back << 8 | word, weights=np.repeat(uses, n), minlength=1 << 16).astype(np.int64)
        at = np.flatnonzero(total)
        yield pa.RecordBatch.from_arrays([pa.array(at), pa.array(total[at])], names=["pair", "n"])

    out = np.zeros(1 << 16, np.int64)
    for r in table.where("c > 0").select("word", "c").mapInArrow(run, "pair long, n long").groupBy("pair").agg(F.sum("n").alias("n")).collect():  # 65,536 rows
        out[r["pair"]] = r["n"]
    out[BLANK << 8 | END] += n_docs
    return out.reshape(256, 256)


def train(rows: DataFrame, words: DataFrame, counts: np.ndarray) -> Model:
    """Model over all texts of (text); ``words``: (word, c) of them; ``counts``: of their bytes."""
    tree, n_bytes = Tree.of(counts), int(counts.sum())
    bits = bits_for(n_bytes)
    if not n_bytes:
        return Model.fresh(tree, bits, [np.zeros((2, 1 << b), np.uint16) for b in bits])
    model = Model.fresh(tree, bits, count_tables(rows, words, tree, bits, n_bytes))
    model.weights, mapped = learn(outcomes(rows, words, model, n_bytes))
    model.refine = Model.mapped(mapped)
    return model


def score(docs: DataFrame, id_col: str = "doc_id", text_col: str = "text", folds: int = FOLDS) -> DataFrame:
    """doc_id, held_out, n_tokens, n_known, train_tokens, base_score, score, bits_per_byte."""
    spark = docs.sparkSession
    ship(spark)
    rows = docs.select(F.col(id_col).cast("long").alias("doc_id"), F.coalesce(F.col(text_col).cast("string"), F.lit("")).alias("text"), held_out(id_col, folds).alias("held_out"))
    table = stash(word_table(rows.withColumn("train", ~F.col("held_out"))), "words")
    n_docs = rows.where("not held_out").count()
    total = table.agg(F.coalesce(F.sum("c"), F.lit(0)).alias("n"), F.count(F.when(F.col("c") > 0, 1)).alias("v")).first()
    n_train, v = total["n"] + n_docs, total["v"] + (n_docs > 0)
    below = n_train + 0.1 * (v + 1)
    model = spark.sparkContext.broadcast(train(rows.where("not held_out").select("text"), table.where("c > 0").select(F.col("word").cast("string").alias("word"), "c"), pair_counts(table, n_docs)).ready())
    least = most_frequent(table, "c_all", HEAD)
    got = table.where(F.col("c_all") >= least).select("h", "c").toArrow()  # at most HEAD rows
    key = got["h"].to_numpy().view(np.uint64)
    order = np.argsort(key)
    c = got["c"].to_numpy()[order]
    head = spark.sparkContext.broadcast((key[order], c > 0, np.log10((c + 0.1) / below)))
    end_base = float(np.log10((n_docs + 0.1) / below))

    def run(batches: Iterator[pa.RecordBatch]) -> Iterator[pa.RecordBatch]:
        keys, known, base = head.value
        uid, scratch = TaskContext.get().partitionId() << 36, Scratch()
        for batch in batches:
            for i, j, data, off in bs.chunked(*bs.flat_bytes(batch.column(1)), size=SCORED_BYTES):
                s = Stream.of(data, off)
                h, back = np.unique(s.word, return_inverse=True)
                at = np.minimum(np.searchsorted(keys, h), max(len(keys) - 1, 0))
                found = keys[at] == h if len(keys) else np.zeros(len(h), bool)
                own, hit = s.text, found[back]
                use, who = at[back][hit], own[hit]
                edge = np.concatenate([[0], np.cumsum(np.bincount(own[~hit], minlength=j - i))]).astype(np.int32)
                cols = [np.arange(uid, uid + j - i), s.n_words + 1, bs.total(known[use], who, j - i).astype(np.int64), bs.total(base[use], who, j - i).astype(np.float64), model.value.log_probability(s, scratch) / np.log(10), np.diff(off).astype(np.int64)]
                uid += j - i
                yield pa.RecordBatch.from_arrays([batch.column(0)[i:j], batch.column(2)[i:j], *map(pa.array, cols), pa.ListArray.from_arrays(edge, pa.array(h[back[~hit]].view(np.int64)))], names=["doc_id", "held_out", "uid", "n_tokens", "known", "base", "score", "n_bytes", "rest"])

    schema = "doc_id long, held_out boolean, uid long, n_tokens long, known long, base double, score double, n_bytes long, rest array<long>"
    with arrow_rows(spark, BATCH):
        part = stash(rows.select("doc_id", "text", "held_out").mapInArrow(run, schema), "partial")
    rare = part.select("uid", F.explode("rest").alias("h")).groupBy("uid", "h").agg(F.count("*").alias("n")).join(table.where(F.col("c_all") < least).select("h", "c"), "h")
    more = rare.groupBy("uid").agg(F.sum(F.when(F.col("c") > 0, F.col("n")).otherwise(0)).alias("more_known"), F.sum(F.col("n") * F.log10((F.col("c") + 0.1) / F.lit(below))).alias("more_base"))
    or0 = lambda name: F.coalesce(name, F.lit(0))
    return part.drop("rest").join(more, "uid", "left").select(
        "doc_id", "held_out", "n_tokens", (F.col("known") + or0("more_known") + F.lit(int(n_docs > 0))).cast("long").alias("n_known"), F.lit(n_train).cast("long").alias("train_tokens"),
        (F.col("base") + or0("more_base") + F.lit(end_base)).alias("base_score"), "score", (-F.col("score") / float(np.log10(2)) / F.greatest("n_bytes", F.lit(1))).alias("bits_per_byte"),
    )
