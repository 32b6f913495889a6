"""Language model: against a slow bit-by-bit reading, and what scores may and may not depend on."""

import collections
import math
import random
import re
import zlib

import numpy as np
import pyarrow as pa
import pytest

from bicount.llm import bytescan as bs
from bicount.llm import mixing_lm as lm

M64 = (1 << 64) - 1
ODD = 0x9E3779B97F4A7C15


def words(text):
    low = bytes(b + 32 if 65 <= b <= 90 else b for b in text.encode())
    return re.findall(rb"[^\x20\x09-\x0d]+", low)


def canonical(text):
    return b"".join(w + b" " for w in words(text)) + b"\n"


def mix(h):
    h ^= h >> 30
    h = h * 0xBF58476D1CE4E5B9 & M64
    h ^= h >> 27
    h = h * 0x94D049BB133111EB & M64
    return h ^ h >> 31


def poly(data):
    return sum((b + 1) * pow(ODD, i, 1 << 64) for i, b in enumerate(data)) & M64


def contexts_by_hand(text):
    """Per byte: hash of each predictor's context, from the definitions alone."""
    data, out = canonical(text), []
    last, so_far = 0, b""
    for p, b in enumerate(data):
        row = []
        for k in lm.ORDERS:
            ctx = 0
            for j in range(k):  # the nearest byte is the highest one
                ctx |= (data[p - 1 - j] if p - 1 - j >= 0 else 0x20) << (8 * (k - 1 - j))
            row.append((ctx + k) * ODD & M64)
        h = poly(so_far) + len(so_far) & M64
        h ^= h >> 29
        pair = h + mix(last) & M64
        pair ^= pair >> 31
        row.append((pair if len(so_far) < lm.PAIRED else h) * ODD & M64)
        out.append([x >> 32 for x in row])
        if b == 0x20:
            last, so_far = mix(poly(so_far) + len(so_far) & M64), b""
        else:
            so_far += bytes([b])
    return data, out


def decisions_by_hand(tree, bits, text):
    """(byte, [(depth, bit, place, [(row, place, check) of each predictor])]) of a text."""
    data, contexts = contexts_by_hand(text)
    before = 0x20
    for b, row in zip(data, contexts):
        pair, before, path = before * 256 + b, b, []
        for d in range(tree.size[pair]):
            spots = []
            for k, c in enumerate(row):
                h = c ^ int(tree.salt[d // 4, pair])
                spots.append(((h * 0x9E3779B1 & 0xFFFFFFFF) >> (36 - bits[k]), int(tree.local[d, pair]), int(lm._CHECK[h & 255])))
            path.append((d, int(tree.bit[d, pair]), d * lm.NEST + int(tree.local[d, pair]), spots))
        yield b, path


def pairs_by_hand(texts):
    out = np.zeros((256, 256), np.int64)
    for t in texts:
        data = canonical(t)
        for a, b in zip(b" " + data, data):
            out[a, b] += 1
    return out


def stream(texts):
    return lm.Stream.of(*bs.flat_bytes(pa.array(texts)))


TEXTS = ["The cat sat on the mat. The cat sat.", "", "a", "  Ünder THE\tcat\n\nmat ", "the mat sat on the cat", "one two three four five six seven eight nine ten " * 30, "zebra 日本語 x"]


@pytest.fixture(scope="module")
def trained(spark):
    lm.ship(spark)
    rows = spark.createDataFrame([(t,) for t in TEXTS], "text string")
    uses = collections.Counter(w for t in TEXTS for w in words(t))
    table = spark.createDataFrame([(w.decode(), n) for w, n in uses.items()], "word string, c long")
    return lm.train(rows, table, pairs_by_hand(TEXTS))


def test_pair_counts(spark):
    lm.ship(spark)
    rows = spark.createDataFrame([(t, True) for t in TEXTS] + [("held out words", False)], "text string, train boolean")
    assert np.array_equal(lm.pair_counts(lm.word_table(rows), len(TEXTS)), pairs_by_hand(TEXTS))


def test_stream_and_contexts():
    s = stream(TEXTS)
    by_hand = [contexts_by_hand(t) for t in TEXTS]
    assert s.data.tobytes() == b"".join(d for d, _ in by_hand)
    assert np.array_equal(np.stack(s.contexts(), 1), np.array([row for _, rows in by_hand for row in rows]))


def test_tables_count_every_decision(trained):
    want = [collections.Counter() for _ in range(lm.PREDICTORS)]
    checks = [collections.defaultdict(list) for _ in range(lm.PREDICTORS)]
    for t in TEXTS:
        for _, path in decisions_by_hand(trained.tree, trained.bits, t):
            for d, bit, _, spots in path:
                for k, (row, place, check) in enumerate(spots):
                    want[k][bit, row * lm.NEST + place] += 1
                    if d % 4 == 0:
                        checks[k][row].append(check)
    for k, table in enumerate(trained.tables):
        got = {(b, int(at)): int(table[b, at]) for b in (0, 1) for at in np.flatnonzero(table[b]) if at % lm.NEST}
        assert got == dict(want[k])
        for row, seen in checks[k].items():
            assert table[0, row * lm.NEST] == sum(seen) // len(seen)


def slow_score(model, text):
    """Log-probability bit by bit, gains moved after every block."""
    ready = model.ready()
    gains, total, at, size = [1.0] * lm.PREDICTORS, 0.0, 0, lm.BLOCK
    found = list(decisions_by_hand(model.tree, model.bits, text))
    while at < len(found):
        block = found[at : at + size]
        slope = [0.0] * lm.PREDICTORS
        for _, path in block:
            for d, bit, where, spots in path:
                own = [abs(int(table[row * lm.NEST]) - check) <= lm.NEAR for table, (row, _, check) in zip(ready.tables, spots)]
                if d % 4 == 0:
                    first = [int(table[row * lm.NEST + 1]) & 15 if mine else 0 for table, (row, _, _), mine in zip(ready.tables, spots, own)]
                    gate = lm.SEEN[0][first[2]] * 12 + lm.SEEN[1][first[1]] * 3 + lm.SEEN[2][first[0]]
                codes = [int(table[row * lm.NEST + place]) >> 4 if mine else 0 for table, (row, place, _), mine in zip(ready.tables, spots, own)]
                parts = [float(ready.weights[k][gate]) * gains[k] * c for k, c in enumerate(codes)]
                x = max(-12 * lm.FINE, min(12 * lm.FINE, round(sum(parts) * lm.FINE)))
                level = math.floor((x + lm.FINE / 4) / (lm.FINE / 2))
                final = (x + int(ready.refine[where * lm.LEVELS + lm.LEVELS // 2 + level])) / (2 * lm.FINE)
                total -= math.log1p(math.exp(-final if bit else final))
                miss = bit - 1 / (1 + math.exp(-final))
                slope = [a + miss * p for a, p in zip(slope, parts)]
        gains = [max(lm.LEAST, min(3.0, g + lm.RATE * a / g / (len(block) + lm.CALM))) for g, a in zip(gains, slope)]
        at, size = at + len(block), min(size * 2, lm.BLOCK_MOST)
    return total


def test_scores_bit_by_bit(trained):
    held = [*TEXTS, "cat mat unknown", "six seven eight nine"]
    got = trained.ready().log_probability(stream(held))
    assert got == pytest.approx([slow_score(trained, t) for t in held], rel=2e-3, abs=1e-3)


class Watched(np.ndarray):
    """A table that notes how many places are looked up in it."""

    seen: list[int] = []

    def take(self, at, *args, **kwargs):
        self.seen.append(len(at))
        return np.asarray(self).take(at, *args, **kwargs)


def test_a_nest_is_read_once_for_all_its_decisions(trained):
    ready, s = trained.ready(), stream(TEXTS)
    want = ready.log_probability(s)
    ready.tables = [t.view(Watched) for t in ready.tables]
    Watched.seen.clear()
    assert np.array_equal(ready.log_probability(s), want)
    assert sum(Watched.seen) == lm.PREDICTORS * int((-(-trained.tree.size[s.pair].astype(int) // 4)).sum())


def test_the_map_is_alike_at_all_places(trained):
    """Prices of outcomes are looked up by mixed log-odds alone."""
    assert (trained.refine.reshape(lm.PLACES, lm.LEVELS) == trained.refine[: lm.LEVELS]).all()


def test_word_table_by_hand(spark):
    lm.ship(spark)
    rows = [(t, i % 3 > 0) for i, t in enumerate(TEXTS * 2)]
    every, learnt = (collections.Counter(w for t, train in rows for w in words(t) if train or x) for x in (True, False))
    found = lm.word_table(spark.createDataFrame(rows, "text string, train boolean").coalesce(1)).collect()
    assert {bytes(r.word): (r.c, r.c_all) for r in found} == {w: (learnt[w], n) for w, n in every.items()} and len(found) == len(every)


def test_decisions_are_a_distribution(trained):
    """Over all bytes that can follow a beginning, and all that can follow these, probabilities add up to 1."""
    ready = trained.ready()
    for start in (b"the ca", b""):
        base = ready.log_probability(raw_stream([start]))[0] if start else 0.0
        one = ready.log_probability(raw_stream([start + bytes([b]) for b in range(256)]))
        assert np.exp(one - base).sum() == pytest.approx(1, abs=1e-4)
    first = np.exp(ready.log_probability(raw_stream([bytes([b]) for b in b"tc "])))
    two = np.exp(ready.log_probability(raw_stream([bytes([a, b]) for a in b"tc " for b in range(256)]))).reshape(3, 256).sum(1)
    assert two == pytest.approx(first, rel=1e-4)


def raw_stream(parts):
    """A stream of given canonical bytes, without an end sign."""
    s = stream([p.decode("latin-1") for p in parts])
    data = np.frombuffer(b"".join(parts), np.uint8)
    off = np.cumsum([0, *map(len, parts)])
    start = [p + o for part, o in zip(parts, off) for p in range(len(part)) if part[p] not in b" \n" and (p == 0 or part[p - 1 : p] == b" ")]

    class Part(lm.Stream):
        def contexts(self):
            rows = [r for part in parts for r in contexts_raw(part)]
            self.pair = np.array([a * 256 + b for part in parts for a, b in zip(b" " + part, part)], np.int64)
            return [np.array([r[k] for r in rows], np.uint32) for k in range(lm.PREDICTORS)]

    return Part(data, off, np.array(start, np.int64), s.text, s.n_words, s.word)


def contexts_raw(part):
    """Contexts of canonical bytes that end anywhere."""
    out, last, so_far = [], 0, b""
    for p, b in enumerate(part):
        row = []
        for k in lm.ORDERS:
            ctx = sum((part[p - 1 - j] if p - 1 - j >= 0 else 0x20) << (8 * (k - 1 - j)) for j in range(k))
            row.append((ctx + k) * ODD & M64)
        h = poly(so_far) + len(so_far) & M64
        h ^= h >> 29
        pair = h + mix(last) & M64
        pair ^= pair >> 31
        out.append([x >> 32 for x in (*row, (pair if len(so_far) < lm.PAIRED else h) * ODD & M64)])
        last, so_far = (mix(poly(so_far) + len(so_far) & M64), b"") if b == 0x20 else (last, so_far + bytes([b]))
    return out


def test_weights_lower_the_loss(trained):
    """Learnt weights and map price the training texts no worse than the first ones."""
    fresh = lm.Model.fresh(trained.tree, trained.bits, trained.tables).ready()
    s = stream(TEXTS)
    assert trained.ready().log_probability(s).sum() >= fresh.log_probability(s).sum()


def test_weights_are_learnt_from_every_decision_of_whole_texts(spark, trained):
    rows = spark.createDataFrame([(t,) for t in TEXTS], "text string")
    uses = collections.Counter(w for t in TEXTS for w in words(t))
    table = spark.createDataFrame([(w.decode(), n) for w, n in uses.items()], "word string, c long")
    half, want = lm.CLASSES // 2, collections.Counter()
    for t in TEXTS:  # one of them has some 1,500 bytes
        for _, path in decisions_by_hand(trained.tree, trained.bits, t):
            for d, bit, _, spots in path:
                own = [abs(int(table_k[0, row * lm.NEST]) - check) <= lm.NEAR for table_k, (row, _, check) in zip(trained.tables, spots)]
                if d % 4 == 0:
                    first = [int(math.log2(table_k[:, row * lm.NEST + 1].sum())) if mine else 0 for table_k, (row, _, _), mine in zip(trained.tables, spots, own)]
                    gate = lm.SEEN[0][first[2]] * 12 + lm.SEEN[1][first[1]] * 3 + lm.SEEN[2][first[0]]
                classes = []
                for table_k, (row, place, _), mine in zip(trained.tables, spots, own):
                    n = [int(x) for x in table_k[:, row * lm.NEST + place]]
                    n[bit] -= 1
                    odds = math.log((n[1] + lm.PRIOR) / (n[0] + lm.PRIOR)) if mine else 0
                    classes.append(half + round(max(-lm.EXTENT, min(lm.EXTENT, odds)) * half / lm.EXTENT))
                want[(int(gate), bit, *classes)] += 1
    found = lm.outcomes(rows, table, trained, 1)
    assert {tuple(map(int, at)): int(found[tuple(at)]) for at in np.argwhere(found)} == dict(want)


def corpus(n, seed):
    r = random.Random(seed)
    vocab = ["".join(r.choice(["th", "er", "on", "an", "re", "st", "né"]) for _ in range(r.randint(1, 4))) for _ in range(150)]
    return [(i, " ".join(r.choice(vocab) for _ in range(r.randint(1, 120)))) for i in range(n)]


def test_same_scores_however_rows_are_dealt(spark):
    df = spark.createDataFrame([*corpus(120, 3), (500, None), (501, "")], "doc_id long, text string")
    runs = [{r.doc_id: (r.score, r.n_known) for r in lm.score(df.repartition(k)).collect()} for k in (1, 4, 7)]
    assert runs[0] == runs[1] == runs[2]


def test_texts_without_words_alone(spark):
    got = lm.score(spark.createDataFrame([(1, ""), (2, " \n"), (3, None)], "doc_id long, text string")).collect()
    assert sorted((r.doc_id, r.n_tokens) for r in got) == [(1, 1), (2, 1), (3, 1)] and len({r.score for r in got}) == 1


def test_scores_depend_on_word_order_and_on_nothing_but_texts(spark):
    rows = corpus(150, 4)
    held = [i for i, _ in rows if zlib.crc32(str(i).encode()) % 10 == 0]
    phrase = "thater onst reanth né stonre " * 3
    rows = [(i, f"{t} {phrase}" if i not in held else t) for i, t in rows]
    rows = [(i, phrase if i == held[0] else t) for i, t in rows]
    shuffled = [(i, " ".join(sorted(t.split()))) if i in held else (i, t) for i, t in rows]
    score = lambda x: {r.doc_id: r.score for r in lm.score(spark.createDataFrame(x, "doc_id long, text string, lang string")).collect()}
    plain = score([(i, t, "en") for i, t in rows])
    other = score([(i, t, str(i % 13)) for i, t in rows])
    mixed = score([(i, t, "en") for i, t in shuffled])
    assert plain == other
    assert sum(plain[i] != mixed[i] for i in held) > len(held) // 2
    assert plain[held[0]] > mixed[held[0]] + 1  # the phrase is known in its order


def test_the_model_beats_the_share_of_words_where_words_recur_in_order(spark):
    r = random.Random(11)
    lines = [" ".join(r.choice("abcdefghijklmnop") * r.randint(1, 4) for _ in range(8)) for _ in range(12)]
    rows = [(i, " ".join(r.choice(lines) for _ in range(20))) for i in range(200)]
    got = lm.score(spark.createDataFrame(rows, "doc_id long, text string")).where("held_out").collect()
    assert sum(x.score for x in got) > 0.8 * sum(x.base_score for x in got)


def test_table_sizes_follow_the_corpus():
    assert lm.bits_for(0) == lm.bits_for(1 << 20) == list(lm.BITS)
    assert lm.bits_for(lm.SMALL * 16**3) == [b + 3 for b in lm.BITS]


def test_no_path_is_long():
    counts = np.zeros((256, 256), np.int64)
    counts[32, [32, 101]] = 10**12, 10**11
    tree = lm.Tree.of(counts)
    sizes = tree.size.reshape(256, 256).astype(float)
    assert sizes.max() <= 22 and ((2.0**-sizes).sum(1) == 1).all() and len({*tree.salt[0]}) == 1
