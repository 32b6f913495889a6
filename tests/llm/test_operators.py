import collections
import itertools
import math
import random
import re
import zlib

import numpy as np
import pyarrow as pa
import pytest
from pyspark.sql import functions as F

from bicount.llm import bytescan as bs
from bicount.llm import decontaminate, html_blocks, keeping, minmax_dedup, mixing_lm, packing, quality_fm, quality_rules, queries, sharding, token_codec, tokens, toxicity

DOCS = "doc_id long, text string, lang string, source string, n_chars long"
RNG = random.Random(5)
VOCAB = ["".join(RNG.choice(["th", "er", "on", "an", "re", "st", "né", "ß"]) for _ in range(RNG.randint(1, 4))) for _ in range(300)]


def prose(n, seed):
    r = random.Random(seed)
    return " ".join(r.choice(VOCAB) for _ in range(n))


@pytest.fixture(scope="module")
def odd(spark):
    """Nulls in every column, empty and long texts, ties, repeated rows, clashing extra columns."""
    long = prose(30_000, 1)
    rows = [
        (0, "", "en", "a", 0), (1, None, None, None, None), (2, " \n\t ", "en", "a", 3), (3, prose(60, 2), "en", "a", 1), (4, prose(60, 2), "en", "a", 1), (4, prose(60, 2), "en", "a", 1),
        (None, prose(60, 3), None, "a", 1), (None, None, None, None, None), (5, long, "de", "b", 2), (6, "one", "en", "b", 3), (7, "one two", "en", "b", 7), (8, "　x\x1cy  z 🎉", "fr", "b", 9), (9, long + " tail", "de", "b", 2),
    ]
    df = spark.createDataFrame(rows, DOCS)
    for c in ("label", "score", "g", "h", "rank", "shard", "key", "_id2", "band", "n"):
        df = df.withColumn(c, F.lit("clash"))
    return df.repartition(3)


@pytest.fixture(scope="module")
def labels(spark):
    return spark.createDataFrame([(3, 1, 0), (5, 1, 0), (6, 0, 1), (7, 0, 1), (None, 1, 1), (8, None, None), (4, 1, 0), (4, 1, 0)], "doc_id long, quality int, toxic int")


@pytest.fixture(scope="module")
def docs(spark, sf):
    return spark.read.parquet(f"{sf}/documents.parquet")


@pytest.fixture(scope="module")
def local(docs):
    return docs.toPandas()


def words(text):
    return (text or "").encode().split()


# ---- text scans and tokens --------------------------------------------------------------------


def test_words_and_hashes():
    texts = ["a b  b", "", "é x y\x0b", None, "b"]
    data, off = bs.flat_bytes(pa.array(texts))
    s, e, n = bs.words(data, off)
    assert [bytes(data[i:j]) for i, j in zip(s, e)] == [w for t in texts for w in words(t)]
    assert n.tolist() == [len(words(t)) for t in texts]
    h = bs.span_hash(data, s, e)
    assert h[1] == h[2] == h[-1] and len(set(h.tolist())) == 4
    cuts = [(i, j) for i, j, *_ in bs.chunked(data, off, 3)]
    assert cuts[0][0] == 0 and cuts[-1][1] == 5 and all(a[1] == b[0] for a, b in zip(cuts, cuts[1:]))


def test_tokens_equal_the_library(local):
    enc = tokens.Encoder()
    r = random.Random(1)
    strange = ["".join(r.choice("ab'sldmretv  \n\t1é½.!　\x1c\x85<|endoftext|>🎉日") for _ in range(r.randrange(40))) for _ in range(3000)]
    texts = local.text.tolist() + strange + ["", "don't 're'll 's", "\n's", "a" * 500]
    ids, counts = enc.encode(texts)
    at = np.concatenate([[0], np.cumsum(counts)])
    want = enc.library.encode_batch(texts, add_special_tokens=False)
    assert all(list(ids[at[i] : at[i + 1]]) == want[i].ids for i in range(len(texts)))


# ---- quality rules (1) ----------------------------------------------------------------------------


def base_by_hand(text):
    w = words(text)
    lines, seen, dup = (text or "").split("\n"), set(), 0
    for x in lines:
        if x.encode().split():
            dup += x in seen
            seen.add(x)
    win = collections.defaultdict(list)
    for i in range(len(w) - 7):
        win[tuple(w[i : i + 8])].append(i)
    cover = {j for v in win.values() if len(v) > 1 for i in v for j in range(i, i + 8)}
    return len(w), sum(len(x.decode()) for x in w), sum((text or "").count(c) for c in "#*$%&|<>"), dup, len(cover)


def test_rules_base_by_hand(spark, docs, local, labels):
    trusted = spark.read.parquet("/root/testdata/sf0.001/labels.parquet").where("quality = 1")
    got = {r.doc_id: r for r in quality_rules.apply_rules(docs, trusted).collect()}
    for i, t in zip(local.doc_id, local.text):
        r, want = got[i], base_by_hand(t)
        assert (r.n_words, r.word_chars, r.n_symbols, r.n_dup_lines, r.n_repeat_words) == want
        assert r.base_failed == (want[0] < 20 or 100 * want[4] > 30 * want[0])
        assert not (r.base_failed and r.kept)


def test_rules_statistic_by_hand(spark, docs, local):
    good = spark.createDataFrame([(int(i),) for i in local.doc_id if i % 3], "doc_id long")
    counts = quality_rules.corpus_counts(docs, good)
    hand = np.zeros((2, quality_rules.BUCKETS), np.int64)
    per = {}
    for i, t in zip(local.doc_id, local.text):
        b, _ = quality_rules.ngram_buckets(*bs.flat_bytes(pa.array([t])), quality_rules.BUCKETS)
        per[i] = b
        hand[0] += np.bincount(b, minlength=quality_rules.BUCKETS)
        hand[1] += np.bincount(b, minlength=quality_rules.BUCKETS) * bool(i % 3)
    assert (counts == hand).all()
    a, share = quality_rules.SMOOTHING, hand[1].sum() / hand[0].sum()
    ratio = np.log((hand[1] + a) / (hand[0] * share + a))
    for r in quality_rules.apply_rules(docs, good).collect():
        assert r.llr == pytest.approx(ratio[per[r.doc_id]].mean() if len(per[r.doc_id]) else 0.0)
        assert r.kept == (not r.base_failed and r.llr >= quality_rules.THRESHOLD)


def test_rules_reject_junk_and_keep_clean(spark):
    d = "/root/testdata/sf0.01"
    lab = spark.read.parquet(f"{d}/labels.parquet")
    r = quality_rules.apply_rules(spark.read.parquet(f"{d}/documents.parquet"), lab.where("quality = 1")).join(lab, "doc_id").where("not base_failed").toPandas()
    assert r[r.quality == 1].kept.all() and r[r.quality == 0].kept.mean() < 0.2


# ---- classifiers (4, 10) ------------------------------------------------------------------------------


def test_pair_sum_identity():
    rng = np.random.default_rng(0)
    m = quality_fm.Machine(0.3, rng.normal(size=quality_fm.FEATURES), rng.normal(size=(quality_fm.FEATURES, quality_fm.RANK)))
    ids, x = rng.choice(quality_fm.FEATURES, 9, replace=False), rng.normal(size=9)
    slow = 0.3 + m.linear[ids] @ x + sum(m.pairs[ids[i]] @ m.pairs[ids[j]] * x[i] * x[j] for i, j in itertools.combinations(range(9), 2))
    assert m.margin(ids, x, np.array([9]))[0] == pytest.approx(slow)


@pytest.mark.parametrize("module,label,least", [(quality_fm, "quality", 0.9), (toxicity, "toxic", 0.9)])
def test_held_out_accuracy(spark, module, label, least):
    d = "/root/testdata/sf0.01"
    docs, lab = spark.read.parquet(f"{d}/documents.parquet"), spark.read.parquet(f"{d}/labels.parquet")
    r = module.score(docs, module.fit(docs, lab)).join(lab, "doc_id").where("held_out").toPandas()
    assert (r.predicted == r[label]).mean() >= least
    assert r.held_out.all() and set(r.doc_id.map(lambda i: zlib.crc32(str(i).encode()) % 5)) == {0}


def test_scores_ignore_other_columns(spark, docs):
    lab = spark.read.parquet("/root/testdata/sf0.001/labels.parquet")
    model = toxicity.fit(docs, lab)
    changed = docs.withColumn("lang", F.lit("xx")).withColumn("source", F.lit(None).cast("string"))
    a, b = (sorted((r.doc_id, r.score) for r in toxicity.score(x, model).collect()) for x in (docs, changed))
    assert a == b


# ---- decontamination (2) -----------------------------------------------------------------------------


def plain_distance(a, b):
    row = list(range(len(b) + 1))
    for i, x in enumerate(a, 1):
        last, row[0] = row[0], i
        for j, y in enumerate(b, 1):
            last, row[j] = row[j], min(row[j] + 1, row[j - 1] + 1, last + (x != y))
    return row[-1]


@pytest.mark.parametrize("rate,found", [(0.0, True), (0.04, True), (0.08, True), (0.3, False)])
def test_edited_passages(rate, found):
    r = random.Random(3)
    items = [(k, prose(40, 100 + k)) for k in range(20)]
    index = decontaminate.Index.of(items)
    hits = 0
    for k, t in items:
        s = list(t)
        for _ in range(int(rate * len(s))):
            p = r.randrange(len(s))
            s[p : p + 1] = r.choice([[], ["x"], [s[p], "y"]])
        doc = prose(150, 500 + k) + " " + "".join(s).upper() + "\n\n" + prose(100, 900 + k)
        got = decontaminate.matches(index, [decontaminate.normal(doc)])
        hits += any(i == k for _, i, *_ in got)
        assert all(i == k for _, i, *_ in got)
    assert hits == (len(items) if found else 0)


def test_alignment_against_plain_distance():
    item = decontaminate.normal(prose(30, 8))
    text = np.frombuffer(item[:40] + b"zz" + item[42:100] + item[103:], np.uint8)
    width = 21
    region = np.zeros(len(item) + width - 1, np.uint8)
    region[10 : 10 + len(text)] = text
    covered, edits = decontaminate.align(item, [region])[0]
    assert covered == len(item) and edits == plain_distance(item, bytes(text)) == 5


def test_short_runs_are_clean(spark):
    item = prose(40, 7)
    docs = spark.createDataFrame([(1, prose(200, 1) + " " + " ".join(item.split()[5:11]) + " " + prose(50, 2)), (2, "x " + item), (3, None)], "doc_id long, text string")
    items = spark.createDataFrame([(9, item), (8, None), (7, ""), (None, item)], "item_id long, text string")
    got = {r.doc_id: r for r in decontaminate.contamination(docs, items).collect()}
    assert not got[1].contaminated and not got[3].contaminated and got[2].item_ids == [9]
    assert [r.doc_id for r in keeping.without_benchmark(docs, items).orderBy("doc_id").collect()] == [1, 3]


def test_contamination_by_search(spark, sf, docs, local):
    items = spark.read.parquet(f"{sf}/benchmark.parquet")
    norm = {r.item_id: decontaminate.normal(r.text) for r in items.collect()}
    got = {r.doc_id: set(r.item_ids) for r in decontaminate.contamination(docs, items).collect()}
    for i, t in zip(local.doc_id, local.text):
        assert {k for k, x in norm.items() if x in decontaminate.normal(t)} <= got[i]


def test_blocks_of_items_give_the_same(spark, sf, docs, monkeypatch):
    items = spark.read.parquet(f"{sf}/benchmark.parquet")
    one = sorted((r.doc_id, tuple(r.item_ids)) for r in decontaminate.contamination(docs, items).collect())
    monkeypatch.setattr(decontaminate, "BLOCK", 1500)
    assert len(list(decontaminate.blocks(items, "item_id", "text"))) > 2
    assert one == sorted((r.doc_id, tuple(r.item_ids)) for r in decontaminate.contamination(docs, items).collect())


def test_a_clean_part_counts_beside_an_edited_one():
    """180 of 300 characters within the budget are found whatever follows them."""
    r = random.Random(3)
    text = "".join(r.choices("abcdefghijklmnop ", k=300)).encode()
    edited = bytearray(text)
    for at in [*range(6, 180, 12), *range(182, 300, 5)]:
        edited[at] = ord("Z")
    index = decontaminate.Index.of([(1, text.decode())])
    got = decontaminate.matches(index, [bytes(edited), bytes(edited[:180])])
    assert [d for d, *_ in got] == [0, 1] and all(n >= 180 and wrong <= 0.1 * n for _, _, n, wrong in got)
    assert decontaminate.matches(decontaminate.Index.of([(1, "short")]), [b"a short one", b"shor t"]) == [(0, 0, 5, 0)]


# ---- sharding (3) ------------------------------------------------------------------------------------


def test_shards(spark):
    rows = [(i, "copy") for i in range(400)] + [(1000 + i, prose(5, i % 150)) for i in range(800)]
    got = sharding.assign(spark.createDataFrame(rows, "doc_id long, text string"), 24)
    r = got.toPandas()
    sizes = r.groupby("shard").size()
    assert len(r) == 1200 and sizes.min() == sizes.max() == 50
    assert all(sorted(g.slot) == list(range(len(g))) for _, g in r.groupby("shard"))
    by_id = dict(rows)
    assert all(s == len(by_id[i].encode()) + 8 and c == zlib.crc32(by_id[i].encode()) for i, s, c in zip(r.doc_id, r["size"], r.text_crc32))
    apart = lambda rounds: sharding.divided(sharding.assign(spark.createDataFrame(rows, "doc_id long, text string"), 24, rounds)).first().rows_apart
    assert apart(5) < apart(0)


def test_small_groups_stay_whole_at_size(spark):
    """100,000 rows, 30 % of them in groups of two, three and eight: at most one group is divided at each shard's limit."""
    group = F.when(F.col("id") < 12_000, F.floor(F.col("id") / 2)).when(F.col("id") < 24_000, F.floor(F.col("id") / 3) + 20_000).when(F.col("id") < 30_000, F.floor(F.col("id") / 8) + 40_000)
    docs = spark.range(100_000).select(F.col("id").alias("doc_id"), F.concat(F.lit("t "), F.coalesce(group, F.col("id") + 100_000).cast("string")).alias("text"))
    placed = sharding.assign(docs, 24)
    found = sharding.divided(placed).first()
    assert found.groups == 10_750 and found.divided_groups <= 23, found
    sizes = {r["count"] for r in placed.groupBy("shard").count().collect()}
    assert max(sizes) - min(sizes) <= 1


@pytest.mark.parametrize("linked", [0.3, 1.0])
def test_only_groups_at_limits_are_divided(spark, linked):
    """Groups of two and one of a third of all rows, with many and with no lone rows."""
    n = 6_000
    group = F.when(F.col("id") < n // 3, F.lit(-1)).when(F.col("id") < n // 3 + int(linked * 2 * n / 3), F.floor(F.col("id") / 2)).otherwise(F.col("id") + 10 * n)
    placed = sharding.assign(spark.range(n).select(F.col("id").alias("doc_id"), group.cast("string").alias("text")), 24)
    found, rows = sharding.divided(placed).first(), placed.toPandas()
    # the large group, limits of overfull shards, cuts of what these leave over; without lone rows to make room,
    # quotas also stop some small groups from coming together (README): 202 of 2,001 when this was written
    assert found.divided_groups <= (1 + 23 + 23 if linked < 1 else 0.15 * found.groups), found
    assert set(rows.groupby("shard").size()) == {250} and all(sorted(g.slot) == list(range(250)) for _, g in rows.groupby("shard"))


def test_table_groups_stay_whole(docs):
    found = sharding.divided(sharding.assign(docs, 24)).first()
    assert found.divided_groups <= 23, found


def test_sharding_is_native(spark, docs):
    plan = sharding.assign(docs)._jdf.queryExecution().toString()
    assert not any(x in plan for x in ("Python", "Pandas", "Arrow", "MapPartitions"))


# ---- extraction (5) --------------------------------------------------------------------------------------


@pytest.mark.parametrize(
    "page,want",
    [
        (None, ""), ("", ""), ("plain", "plain"),
        ("<nav><a>x</a></nav><article><h1>T</h1><p>a &amp; b<br>c</p><!-- no --><p> d\n e </p><script>s()</script></article><footer>f</footer>", "T\na & b c\nd e"),
        ("<article><p>one<p>two<div class='comments'><p>reader</p></div></article>", "one\ntwo"),
        ("<article><p><b>one<br><p>two</article>rest", "one\ntwo"),
        ("<body><header>site</header><main><section><p>x</p></section><form>go<input></form></main><aside>y</aside>", "x"),
        ("<article><p>cut off &lt;i&gt; <b", "cut off <i>"),
        ("<div class='cookie-notice'>c</div><article><p>x</p><div id='sidebar'>s</div><p>y</p></article>", "x\ny"),
    ],
)
def test_extraction(page, want):
    assert html_blocks.extract(page) == want


def test_curve_on_unmarked_pages():
    menu = "".join(f"<li><a href='/{i}'>menu {i}</a></li>" for i in range(8))
    body = "".join(f"<p>{prose(25, i)}</p>" for i in range(4))
    page = f"<html><body><ul>{menu}</ul><div>{body}<p>Short.</p>{body}</div><ul>{menu}</ul></body></html>"
    got = html_blocks.extract(page).split("\n")
    assert len(got) == 9 and got[4] == "Short." and not any("menu" in x for x in got)
    assert html_blocks.stretches([0, 5, 0, 0, 90, 10, 80, 0, 0, 0, 3]) == [(4, 7)]


def test_curve_beside_marked_parts():
    """A story outside the marked teasers surges; short lines beside a long marked part don't."""
    story = [prose(25, i) for i in range(4)]
    cards = "".join(f"<article class='card'><p>teaser {i}</p></article>" for i in range(3))
    menu = "<ul>" + "".join(f"<li><a href='/{i}'>menu {i}</a></li>" for i in range(8)) + "</ul>"
    page = f"<body>{menu}{cards}<div>{''.join(f'<p>{t}</p>' for t in story)}</div>{menu}</body>"
    assert html_blocks.extract(page).split("\n") == ["teaser 0", "teaser 1", "teaser 2", *story]
    assert html_blocks.extract(f"<p>before</p><article>{''.join(f'<p>{t}</p>' for t in story)}</article><p>after</p>").split("\n") == story


@pytest.mark.parametrize(
    ("page", "want"),
    [
        ("<article title='The hidden city'><p>one</p></article>", "one"),
        ("<article><p data-id='related'>one</p><p>two</p></article>", "one\ntwo"),
        ("<article><p data-x='hidden'>one</p></article>", "one"),
        ("<article><section class='search'>one</section><p>two</p></article>", "one\ntwo"),
        ("<article><p class='legal'>one</p></article>", "one"),
        ("<article><div id='sidebar' width='5'>s</div><p>one</p></article>", "one"),
        ("<article><div id='sidebar' ID='x'>s</div><p aria-label='a > b' hidden>t</p><p>one</p></article>", "one"),
        ("<article><p>short</p></article><div><p>" + "long words of a story " * 9 + "</p></div>", "short\n" + ("long words of a story " * 9).strip()),
    ],
)
def test_attributes_and_weights(page, want):
    assert html_blocks.extract(page) == want


def test_curve_by_hand():
    """Surge and dive against a search over all windows."""
    r = random.Random(6)
    for _ in range(400):
        w = [r.choice([0, 0, 3, 20, 40, 90, 200]) for _ in range(r.randint(0, 12))]
        heavy = lambda i: any(sum(w[a : a + 3] if a >= 0 else w[: a + 3]) > html_blocks.SURGE for a in range(i - 2, i + 1))  # noqa: E731, B023
        want, i = [], 0
        while i < len(w):
            j = i
            if w[i] and heavy(i):
                j = i + 1
                while j < len(w) and (w[j] or heavy(j) and sum(w[j : j + 3])):
                    j += 1
                want.append((i, j))
            i = max(j, i + 1)
        assert html_blocks.stretches(w) == want


def test_every_page_goes_through_the_curve(spark, sf, monkeypatch):
    seen = []
    whole = html_blocks.stretches
    monkeypatch.setattr(html_blocks, "stretches", lambda w: seen.append(whole(w)) or seen[-1])
    pages = [r.html for r in spark.read.parquet(f"{sf}/pages.parquet").select("html").collect()]
    for page in pages:
        html_blocks.extract(page)
    assert len(seen) == len(pages) and all(seen)


def test_no_pages(spark):
    got = html_blocks.main_text(spark.createDataFrame([], "page_id long, url string, html string"))
    assert got.columns == ["page_id", "url", "text", "n_chars"] and got.count() == 0


def test_pages_keep_their_article(spark, sf):
    rows = html_blocks.main_text(spark.read.parquet(f"{sf}/pages.parquet")).collect()
    assert all(r.n_chars == len(r.text) and r.text for r in rows)


# ---- near duplicates (6) ---------------------------------------------------------------------------------


def groups_by_hand(rows, size, percent):
    sets = {}
    for i, t in rows:
        w = [x.lower() for x in words(t)]
        sets[i] = {tuple(w[k : k + size]) for k in range(len(w) - size + 1)} if len(w) >= size else ({tuple(w)} if w else set())
    root = {i: i for i in sets}

    def top(a):
        while root[a] != a:
            a = root[a]
        return a

    for a, b in itertools.combinations(sets, 2):
        both = len(sets[a] & sets[b])
        if both and 100 * both >= percent * len(sets[a] | sets[b]):
            x, y = sorted((top(a), top(b)))
            root[y] = x
    return {i: (len(s), top(i)) for i, s in sets.items()}


@pytest.mark.parametrize("size,percent", [(3, 85), (5, 80)])
def test_near_duplicates_by_hand(spark, size, percent):
    r = random.Random(2)
    rows = []
    for g in range(12):
        base = prose(80, 50 + g).split()
        for _ in range(r.randint(1, 9)):
            w = list(base)
            for _ in range(r.randint(0, 5)):
                w[r.randrange(len(w))] = r.choice(VOCAB)
            rows.append((len(rows), " ".join(w).upper() if r.random() < 0.2 else " ".join(w)))
    rows += [(900, ""), (901, None), (902, "one"), (903, "one"), (904, "One two"), (905, "one two")]
    got = minmax_dedup.near_duplicates(spark.createDataFrame(rows, "doc_id long, text string"), size, percent).collect()
    assert {x.doc_id: (x.n_shingles, x.component_id) for x in got} == groups_by_hand(rows, size, percent)
    assert all(x.kept == (x.doc_id == x.component_id) for x in got)


def test_min_and_max_estimate_similarity():
    rng = np.random.default_rng(1)
    x = rng.integers(0, 2**63, 1000).astype(np.uint64)
    y = np.concatenate([x[:800], rng.integers(0, 2**63, 200).astype(np.uint64)])
    a, b = minmax_dedup.permutations(400)
    assert (minmax_dedup.signature(np.sort(x), a, b) == minmax_dedup.signature(np.sort(y), a, b)).mean() == pytest.approx(800 / 1200, abs=0.05)


@pytest.mark.parametrize("percent", [80, 85])
def test_few_pairs_at_the_threshold_are_left_out(percent):
    n, p = minmax_dedup.bands_for(percent) * minmax_dedup.ROWS, percent / 100
    lost = lambda least: sum(math.comb(n, k) * p**k * (1 - p) ** (n - k) for k in range(n + 1) if k / n < least)
    assert lost(minmax_dedup.least_share(percent)) < minmax_dedup.MISS < lost(p - 0.15)


def test_a_chain_is_one_group(spark):
    base = prose(100, 77).split()
    rows = []
    for k in range(6):
        w = list(base)
        w[: 3 * k] = [f"x{i}" for i in range(3 * k)]
        rows.append((k, " ".join(w)))
    got = minmax_dedup.near_duplicates(spark.createDataFrame(rows, "doc_id long, text string"), 3, 85).collect()
    assert {x.doc_id: (x.n_shingles, x.component_id) for x in got} == groups_by_hand(rows, 3, 85)


def test_recall_by_similarity(spark):
    """1,500 pairs a little above the threshold, in steps of similarity: none may be missed (at 85 % a loss of 1.2e-6 is expected)."""
    r = random.Random(12)
    rows, steps = [], {}
    while len(steps) < 1_500:
        n = r.choice([30, 60, 120, 250])
        w = [f"w{r.randrange(10**9)}" for _ in range(n)]
        v = list(w)
        for at in r.sample(range(n), max(1, int(n * r.uniform(0.01, 0.05)))):
            v[at] = f"v{r.randrange(10**9)}"
        a, b = ({tuple(x[i : i + 3]) for i in range(n - 2)} for x in (w, v))
        share = 100 * len(a & b) / len(a | b)
        if 85 <= share < 97:
            steps[len(steps)] = int(share)
            rows += [(2 * len(steps), " ".join(w)), (2 * len(steps) + 1, " ".join(v))]
    got = {x.doc_id: x.component_id for x in minmax_dedup.near_duplicates(spark.createDataFrame(rows, "doc_id long, text string"), 3, 85).collect()}
    found = collections.Counter(step for k, step in steps.items() if got[2 * k + 3] == got[2 * k + 2])
    assert found == collections.Counter(steps.values()) and min(steps.values()) == 85


# ---- language model (7) -------------------------------------------------------------------------------------


def test_base_score_by_hand(docs, local):
    got = {r.doc_id: r for r in mixing_lm.score(docs).collect()}
    held = {i: zlib.crc32(str(i).encode()) % 10 == 0 for i in local.doc_id}
    toks = {i: [w.lower() for w in words(t)] + ["end"] for i, t in zip(local.doc_id, local.text)}
    c = collections.Counter(w for i, t in toks.items() if not held[i] for w in t)
    n, v = sum(c.values()), len(c)
    for i, t in toks.items():
        r = got[i]
        assert (r.held_out, r.n_tokens, r.n_known, r.train_tokens) == (held[i], len(t), sum(c[w] > 0 for w in t), n)
        assert r.base_score == pytest.approx(sum(math.log10((c[w] + 0.1) / (n + 0.1 * (v + 1))) for w in t))
        assert r.score < 0 and r.bits_per_byte > 0


def test_seen_words_cost_less(docs):
    r = mixing_lm.score(docs).groupBy("held_out").agg((-F.sum("score") / F.sum("n_tokens")).alias("c")).toPandas().set_index("held_out").c
    assert r[False] <= r[True] < 10


def test_rare_words_teach_the_words_so_far(spark):
    """131,100 words used twice don't keep words used once out of the statistics."""
    r = random.Random(8)
    letters = lambda n: "".join(r.choices("abcdefgh", k=n))
    common = sorted({letters(6) for _ in range(240_000)})[:131_100]
    tail = {letters(3): letters(8) for _ in range(100)}
    rare = lambda: " ".join(f"{key}zzzzz{end}{letters(3)}" for key, end in tail.items() for _ in range(4))
    train, held = [[i for i in range(100) if (zlib.crc32(str(i).encode()) % 10 == 0) == x] for x in (False, True)]
    rows = [(train[0], " ".join(common)), (train[1], " ".join(common)), (train[2], rare()), (train[3], "top " * 900), (held[0], rare())]
    got = {x.doc_id: x.bits_per_byte for x in mixing_lm.score(spark.createDataFrame(rows, "doc_id long, text string")).collect()}
    assert len(common) == 131_100 and got[held[0]] < 2.5, got[held[0]]


# ---- packing (8) --------------------------------------------------------------------------------------------


def test_fullest_is_optimal():
    r = random.Random(4)
    for _ in range(60):
        counts = {r.randint(1, 40): r.randint(1, 3) for _ in range(r.randint(1, 6))}
        room = r.randint(1, 90)
        best = max(s for s in (sum(k * n for k, n in zip(counts, use)) for use in itertools.product(*[range(c + 1) for c in counts.values()])) if s <= room)
        used = packing.fullest(counts, room)
        assert sum(k * n for k, n in used.items()) == best and all(n <= counts[k] for k, n in used.items())


@pytest.mark.parametrize("histogram", [{600: 1000}, {1023: 5}, {k: 1 + k % 7 for k in range(1, 1024, 3)}, {700: 3, 1: 1}, {}])
def test_plan_places_everything(histogram):
    p = packing.plan(dict(histogram))
    place = packing.Placer(p)
    length = np.concatenate([np.full(n, k) for k, n in histogram.items()] + [np.zeros(0, np.int64)]).astype(np.int64)
    rank = np.concatenate([np.arange(n) for n in histogram.values()] + [np.zeros(0, np.int64)]).astype(np.int64)
    item, start, size, seq, off = place(length, rank)
    assert size.sum() == length.sum() and (np.bincount(item, weights=size, minlength=len(length)) == length).all()
    order = np.lexsort((off, seq))
    want = [x for _, g in itertools.groupby(order.tolist(), key=lambda i: seq[i]) for x in itertools.accumulate([0, *[size[i] for i in g][:-1]])]
    assert off[order].tolist() == want
    assert len(seq) == 0 or (np.bincount(seq, weights=size) <= 1024).all()
    assert p.padding < 1024


def test_pieces(docs, local):
    r = packing.pack(docs).toPandas()
    enc = tokens.Encoder().library
    ids = {i: np.array(enc.encode(t or "", add_special_tokens=False).ids + [0], "<u4") for i, t in zip(local.doc_id, local.text)}
    for x in r.itertuples():
        assert x.ids_crc32 == zlib.crc32(ids[x.doc_id][x.start : x.start + x.length].tobytes()) and x.doc_tokens == len(ids[x.doc_id])
    for i, g in r.sort_values("start").groupby("doc_id"):
        assert (g.start == g.length.cumsum() - g.length).all() and g.length.sum() == len(ids[i])
    for _, g in r.sort_values("offset").groupby("sequence_id"):
        assert (g.offset == g.length.cumsum() - g.length).all() and g.length.sum() <= 1024


# ---- token files (9) ------------------------------------------------------------------------------------------


def test_code_lengths():
    rng = np.random.default_rng(3)
    counts = (rng.pareto(0.4, 3000) * 3).astype(np.int64)
    for limit in (12, 20):
        n = token_codec.code_lengths(counts, limit)
        assert n.max() <= limit and ((n > 0) == (counts > 0)).all() and (2.0 ** -n[n > 0].astype(float)).sum() == pytest.approx(1)
    assert token_codec.code_lengths(np.array([0, 5, 0])).tolist() == [0, 1, 0]
    assert sorted(token_codec.code_lengths(np.array([8, 4, 2, 1, 1])).tolist()) == [1, 2, 3, 4, 4]


@pytest.mark.parametrize("n", [0, 1, 255, 256, 257, 5000])
def test_blocks_decode(n):
    rng = np.random.default_rng(n)
    ids = (rng.pareto(1, n) * 5).astype(np.int64).clip(0, 999).astype(np.uint16)
    lengths = token_codec.code_lengths(np.bincount(np.append(ids, [0, 1]), minlength=1000))
    counts = np.array([n // 2, 0, n - n // 2])
    block = token_codec.encode_block([3, None, -7], counts, ids, token_codec.canonical(lengths), lengths)
    docs, known, c, out = token_codec.decode_block(block, token_codec.lookup(lengths))
    assert (out == ids).all() and c.tolist() == counts.tolist() and docs[0] == 3 and docs[2] == -7 and known.tolist() == [True, False, True]


@pytest.mark.parametrize("order", ["doc_id", "text"])
def test_files_round_trip(docs, local, order):
    got = token_codec.round_trip(docs.orderBy(order)).toPandas().sort_values("doc_id")
    enc, start = tokens.Encoder().library, 0
    for x, (i, t) in zip(got.itertuples(), sorted(zip(local.doc_id, local.text))):
        ids = np.array(enc.encode(t or "", add_special_tokens=False).ids + [0], "<u4")
        assert (x.doc_id, x.start, x.n_tokens, x.ids_crc32) == (i, start, len(ids), zlib.crc32(ids.tobytes()))
        start += len(ids)


# ---- toxicity (10) ----------------------------------------------------------------------------------------------


def grams_by_hand(text):
    low = "".join(c.lower() if "A" <= c <= "Z" else c for c in text)
    out = set()
    for w in re.findall(r"[^\x20\x09-\x0d]+", low):
        bounded = f" {w} "
        for size in toxicity.SIZES:
            out |= {bounded[i : i + size] for i in range(max(1, len(bounded) - size + 1))}
    return out


def test_features_are_character_ngrams():
    texts = ["日本語", "Über né", "a", "", "the THE 🎉🎉 x", "one two one"]
    data, off = bs.flat_bytes(pa.array(texts))
    own, gram = toxicity.present(data, off)
    bucket = lambda g: int(bs.span_hash(np.frombuffer(g.encode(), np.uint8), np.array([0]), np.array([len(g.encode())]))[0] & np.uint64(toxicity.BUCKETS - 1))
    for i, t in enumerate(texts):
        assert set(gram[own == i].tolist()) == {bucket(g) for g in grams_by_hand(t)}, t
    assert len(grams_by_hand("日本語")) == 3 + 2 + 1  # the bounded word has five characters


def test_ratios_by_hand():
    df, totals = np.array([[3.0, 0, 5, 1], [1, 4, 5, 0]]), np.array([6.0, 5])
    want = [math.log((b + 1) / (df[1].sum() + 4)) - math.log((a + 1) / (df[0].sum() + 4)) for a, b in zip(*df)]
    assert toxicity.ratios(df, totals).tolist() == pytest.approx(want)
    assert not toxicity.ratios(df, np.array([6.0, 0])).any()


# ---- every operator on odd tables --------------------------------------------------------------------------------


OPERATORS = {
    "rules": lambda d, lab, items: quality_rules.apply_rules(d, lab.where("quality = 1")),
    "fm": lambda d, lab, items: quality_fm.score(d, quality_fm.fit(d, lab)),
    "toxicity": lambda d, lab, items: toxicity.score(d, toxicity.fit(d, lab)),
    "decontaminate": lambda d, lab, items: decontaminate.contamination(d, items),
    "sharding": lambda d, lab, items: sharding.assign(d),
    "dedup": lambda d, lab, items: minmax_dedup.near_duplicates(d, 3, 85),
    "lm": lambda d, lab, items: mixing_lm.score(d),
    "codec": lambda d, lab, items: token_codec.round_trip(d),
    "packing": lambda d, lab, items: packing.pack(d).select("doc_id", "doc_tokens").where("true"),
}


@pytest.mark.parametrize("name", OPERATORS)
def test_odd_tables(spark, odd, labels, name):
    items = spark.createDataFrame([(1, prose(30, 9))], "item_id long, text string")
    rows = OPERATORS[name](odd, labels, items).collect()
    ids = collections.Counter(r.doc_id for r in rows)
    if name == "packing":
        assert set(ids) == {None, *range(10)}
    else:
        assert ids == collections.Counter(r.doc_id for r in odd.collect())
    none = odd.where("false")
    assert OPERATORS[name](none, labels.where("false"), items.where("false")).count() == 0
    if name in ("fm", "toxicity"):
        assert all(0 <= r.score <= 1 for r in rows)
        assert len({r.score for r in OPERATORS[name](odd, labels.where("false"), items).collect()}) == 1
    if name == "dedup":
        by = collections.defaultdict(set)
        for r in rows:
            by[r.doc_id].add((r.component_id, r.kept))
        assert by[3] == {(3, True)} and by[4] == {(3, False)} and by[None] == {(None, True)} and by[9] == {(5, False)} and by[0] == {(0, True)}


def test_odd_pages(spark):
    rows = [(1, None, None), (1, None, None), (None, "u", "<article>x</article>"), (2, "u", ""), (3, "u", "<p>" + prose(50_000, 1))]
    got = html_blocks.main_text(spark.createDataFrame(rows, "page_id long, url string, html string").withColumn("text", F.lit("clash"))).collect()
    assert sorted((r.page_id or 0, r.n_chars > 0) for r in got) == [(0, True), (1, False), (1, False), (2, False), (3, True)]


def test_registered_names():
    assert [n.split("_")[0] for n in queries.queries()] == [f"op{i}" for i in range(1, 11)]
