"""The vector operators: extraction, scoring, packing, both substring removals, near duplicates, pipeline."""

import hashlib
import html
import math
import random
import re
import zlib
from collections import Counter, defaultdict

import numpy as np
import pytest
from pyspark.sql import functions as F

import corpus_pipeline
from probcore.llm import html_extract, lm_scoring, near_dedup, packing, substring_dedup, suffix_dedup
from probcore.llm import kernels as K

DOCS = "doc_id bigint, text string, lang string, source string, n_chars bigint"
WORDS = r"[^\x20\x09-\x0D]+"


@pytest.fixture
def docs(spark):
    return lambda rows: spark.createDataFrame([(i, t, None, None, None) for i, t in rows], DOCS)


def prose(seed, n, vocabulary=400):
    r = random.Random(seed)
    return " ".join(f"w{r.randrange(vocabulary)}" for _ in range(n))


ODD = ["", None, " ", "one", "é ö\tü\nß  x\x0by", "a " * 3000, "x" * 5000, prose(1, 20_000)]


# Kernels.
def test_words_and_hashes():
    import pyarrow as pa

    texts = ["", "é b\tc", None, "x", " lead b trail "]
    got = []
    for run in K.runs(pa.array(texts), 4):
        words = K.words_of(run)
        codes = K.word_codes(run, words)
        got += [(run.first + t, run.data[a:b].tobytes().decode(), int(c)) for t, a, b, c in zip(words.text, words.begin, words.end, codes, strict=True)]
    assert [(t, w) for t, w, _ in got] == [(i, w) for i, x in enumerate(texts) for w in re.findall(WORDS, x or "")]
    assert len({c for _, w, c in got if w == "b"}) == 1 and len({c for _, _, c in got}) == len({w for _, w, _ in got})


def test_difference_cover_meets_every_shift():
    d = set(substring_dedup.COVER)
    assert all(any((i + s) % 31 in d and (j + s) % 31 in d for s in range(31)) for i in range(31) for j in range(31))


# Substring removal.
def brute_windows(rows, size=50):
    words = {i: re.findall(WORDS, t or "") for i, t in rows}
    first, out = {}, {}
    for i in sorted(x for x in words if x is not None):
        for p in range(len(words[i]) - size + 1):
            first.setdefault(tuple(words[i][p:p + size]), i)
    for i, w in words.items():
        gone = set()
        for p in range(len(w) - size + 1):
            if i is not None and first[tuple(w[p:p + size])] < i:
                gone.update(range(p, p + size))
        out[i] = (len(w), len(gone), hashlib.sha256(" ".join(x for j, x in enumerate(w) if j not in gone).encode()).hexdigest())
    return out


def shared_rows():
    a, b = prose(2, 300), prose(3, 200)
    x = a.split()
    return [(5, a), (7, a), (9, " ".join(["new", *x[40:100], "x", *b.split()])), (2, b), (11, " ".join(x[10:59])), (12, " ".join(["q", *x[100:150]])), (13, "r " * 120), (14, "r " * 60), (7, a), (20, " ".join(b.split()[:120])), (21, " ".join([*x[3:60], *x[3:60]]))]


def test_removed_windows(docs):
    rows = shared_rows() + [(100 + i, t) for i, t in enumerate(ODD)] + [(None, prose(2, 300))]
    want = brute_windows(rows)
    got = substring_dedup.digest(docs(rows)).collect()
    assert len(got) == len(rows)
    for r in got:
        assert (r["n_words"], r["n_removed"], r["kept_sha256"]) == want[r["doc_id"]]
    assert substring_dedup.digest(docs([])).count() == 0


def brute_bytes(rows, size=200):
    data = [(i, (t or "").encode()) for i, t in rows]
    count = Counter(d[p:p + size] for i, d in data for p in range(len(d) - size + 1))
    out = {}
    for i, d in data:
        gone = bytearray(len(d))
        for p in range(len(d) - size + 1):
            if count[d[p:p + size]] > 1:
                gone[p:p + size] = b"\1" * size
        out[i] = (len(d), sum(gone), len(re.findall(b"\1+", bytes(gone))), hashlib.sha256(bytes(x for x, g in zip(d, gone, strict=True) if not g)).hexdigest())
    return out


def test_removed_bytes(docs):
    r = random.Random(8)
    blob = "".join(r.choice("abcdé") for _ in range(900))
    odd = [t for t in ODD if not t or len(t) < 10_000]
    rows = shared_rows() + [(100 + i, t) for i, t in enumerate(odd)] + [(None, blob), (200, blob), (201, "z" + blob[300:520] + "y" + blob[600:799] + "x"), (202, blob[300:500]), (203, "ab" * 400), (204, "-" * 199), (205, blob[100:301] + "qq" + blob[100:301])]
    want = brute_bytes(rows)
    got = suffix_dedup.digest(docs(rows)).collect()
    assert len(got) == len(rows)
    for x in got:
        assert (x["n_bytes"], x["n_removed"], x["n_spans"], x["kept_sha256"]) == want[x["doc_id"]], x["doc_id"]
    assert suffix_dedup.digest(docs([])).count() == 0


@pytest.mark.parametrize("seed", range(3))
def test_removed_bytes_of_edited_copies(docs, seed):
    r = random.Random(seed)
    base = "".join(r.choice("abcdefgh ") for _ in range(1500))
    rows = []
    for i in range(8):
        t = list(base[r.randrange(200):1500 - r.randrange(200)])
        for _ in range(r.randrange(6)):
            t[r.randrange(len(t))] = "#"
        rows.append((i, "".join(t)))
    want = brute_bytes(rows)
    for x in suffix_dedup.digest(docs(rows)).collect():
        assert (x["n_bytes"], x["n_removed"], x["n_spans"], x["kept_sha256"]) == want[x["doc_id"]]


def test_sql_of_both_removals():
    """The SQL against brute force, one row an id."""
    import duckdb

    r = random.Random(9)
    blob = "".join(r.choice("abcdé") for _ in range(1_500))
    odd = [t for t in ODD if not t or len(t) < 10_000]
    rows = list(dict(shared_rows()).items()) + [(100 + i, t) for i, t in enumerate(odd)] + [(200, blob), (201, "z" + blob[300:520] + "y" + blob[600:799]), (202, blob[480:720]), (203, "ab" * 400), (204, blob[100:301] + "qq" + blob[100:301])]
    db = duckdb.connect()
    db.execute("CREATE TABLE documents (doc_id BIGINT, text VARCHAR)")
    db.executemany("INSERT INTO documents VALUES (?, ?)", rows)
    assert {i: tuple(x) for i, *x in db.execute(substring_dedup.oracle_sql()).fetchall()} == brute_windows(rows)
    assert {i: tuple(x) for i, *x in db.execute(suffix_dedup.oracle_sql()).fetchall()} == brute_bytes(rows)
    db.execute("DELETE FROM documents")
    assert db.execute(substring_dedup.oracle_sql()).fetchall() == db.execute(suffix_dedup.oracle_sql()).fetchall() == []


# Near duplicates.
def weights_of(rows):
    """The element weights by hand: ln(1 + T / c) of each slot's share of all elements, one set for each row."""
    import pyarrow as pa

    held = [set(near_dedup.elements(next(K.runs(pa.array([t or ""]))))[1].tolist()) for _, t in rows]
    slot = lambda x: x >> (64 - near_dedup.SLOT_BITS)
    c = Counter(slot(x) for s in held for x in s)
    total = c.total()
    weight = {x: math.log(1 + total / c[slot(x)]) for s in held for x in s}
    return held, weight.__getitem__


def brute_classes(rows, rules=("tfidf", "plain")):
    held, weight = weights_of(rows)
    total = lambda xs: sum(map(weight, xs))
    sets = [Counter(tuple(w[p:p + 5]) for p in range(len(w) - 4)) if len(w) >= 5 else Counter([tuple(w)] if w else []) for w in (re.findall(WORDS, t or "") for _, t in rows)]
    parent = list(range(len(rows)))

    def root(x):
        while parent[x] != x:
            x = parent[x]
        return x

    for a in range(len(rows)):
        for b in range(a):
            if not sets[a] or not sets[b] or rows[a][0] is None or rows[b][0] is None:
                continue
            plain = sum((sets[a] & sets[b]).values()) >= 0.8 * sum((sets[a] | sets[b]).values())
            if "plain" in rules and plain or "tfidf" in rules and held[a] & held[b] and total(held[a] & held[b]) >= 0.8 * total(held[a] | held[b]):
                parent[root(a)] = root(b)
    least = {}
    for x in range(len(rows)):
        if rows[x][0] is not None:
            least[root(x)] = min(least.get(root(x), rows[x][0]), rows[x][0])
    return {i: least.get(root(x)) for x, (i, _) in enumerate(rows)}


def near_rows():
    r = random.Random(6)
    rows = []
    for family in range(6):
        base = prose(50 + family, 260, 5000).split()
        for copy in range(9):
            w = list(base)
            for _ in range(r.choice((0, 0, 1, 2, 3, 9, 30))):
                w[r.randrange(len(w))] = f"e{r.randrange(10**6)}"
            rows.append((family * 20 + copy, " ".join(w)))
    return rows


def test_classes(docs):
    rows = near_rows() + [(900, ""), (901, None), (902, "a b"), (903, "a b"), (904, "a  b"), (905, "b a"), (906, "one"), (3, near_rows()[3][1]), (950, prose(1, 20_000)), (951, prose(1, 20_000) + " end")]
    want = brute_classes(rows)
    got = near_dedup.classes(docs(rows).withColumns({c: F.lit(1) for c in ("id", "bands", "class_id", "root")})).collect()
    assert len(got) == len(rows)
    assert {r["doc_id"]: r["class_id"] for r in got} == want
    empty = near_dedup.classes(docs([]))
    assert empty.count() == 0
    assert near_dedup.classes(docs([(None, "a b c d e f"), (1, "x")])).where("doc_id is null").first()["class_id"] is None


def test_links_under_either_weighting(docs):
    """Short variants of one text hold a third of all shingles, so their common shingles weigh little."""
    r, base, rows = random.Random(9), prose(77, 60, 5000).split(), []
    for i in range(60):
        w = list(base)
        for at in r.sample(range(60), r.choice((0, 1, 1, 2, 3))):
            w[at] = f"e{r.randrange(10**6)}"
        rows.append((i, " ".join(w)))
    rows += [(100 + i, prose(300 + i, 60, 5000)) for i in range(120)]
    rows += [(300 + 2 * i + j, " ".join([*prose(900 + i, 60, 5000).split(), *base[20 * j:20 * j + 8]])) for i in range(12) for j in range(2)]
    both, plain, weighted = brute_classes(rows), brute_classes(rows, ("plain",)), brute_classes(rows, ("tfidf",))
    assert both != plain and both != weighted
    got = {x["doc_id"]: x["class_id"] for x in near_dedup.classes(docs(rows)).collect()}
    assert got == both


def test_blocks_of_a_hot_bucket_lose_no_link(docs, monkeypatch):
    monkeypatch.setattr(near_dedup, "BLOCK", 3)
    monkeypatch.setattr(near_dedup, "PIECE", 50)
    rows = near_rows()
    monkeypatch.setattr(near_dedup.blocked, "__defaults__", (3,))
    assert {x["doc_id"]: x["class_id"] for x in near_dedup.classes(docs(rows)).collect()} == brute_classes(rows)


def test_two_texts_under_one_id(docs):
    a, b = prose(1, 80), prose(2, 80)
    got = Counter(tuple(x) for x in near_dedup.classes(docs([(5, a), (5, b), (7, b), (9, a), (9, "x y")])).collect())
    assert got == Counter([(5, 5, 2), (5, 5, 2), (7, 5, 2), (9, 5, 2), (9, 9, 1)])
    kept = [tuple(x)[:2] for x in near_dedup.keep_one(docs([(5, a), (5, b), (7, b), (9, a), (9, "x y")])).collect()]
    assert sorted(kept) == sorted([(5, a), (5, b), (9, "x y")])


def test_one_of_each_class_stays(docs):
    rows = near_rows() + [(3, near_rows()[3][1]), (None, "a"), (500, None)]
    frame = docs(rows).withColumn("class_id", F.lit(-1))
    kept = near_dedup.keep_one(frame)
    assert kept.columns == frame.columns
    heads = set(brute_classes([x for x in rows if x[0] is not None]).values())
    assert Counter(r["doc_id"] for r in kept.collect()) == Counter([*heads, None])


def test_samples_estimate_weighted_similarity():
    weights = np.linspace(0.5, 3.0, near_dedup.SLOTS).astype(np.float32)
    table = near_dedup.sample_table(weights, 400)
    a, b = np.arange(0, 1000) * 50, np.arange(150, 1150) * 50
    shared = weights[np.intersect1d(a, b)].sum() / weights[np.union1d(a, b)].sum()
    assert (table[a].min(axis=0) == table[b].min(axis=0)).mean() == pytest.approx(shared, abs=0.08)


# Scoring.
def brute_base(rows):
    lower = str.maketrans("ABCDEFGHIJKLMNOPQRSTUVWXYZ", "abcdefghijklmnopqrstuvwxyz")
    tokens = [(i, [*re.findall(WORDS, (t or "").translate(lower)), None]) for i, t in rows]
    held = lambda i: i is not None and zlib.crc32(str(i).encode()) % 5 == 1
    c = Counter(x for i, w in tokens if not held(i) for x in w)
    n, v = sum(c.values()), len(c)
    return [(i, held(i), len(w), sum(c[x] > 0 for x in w), n, sum(math.log10((c[x] + 0.5) / (n + 0.5 * (v + 1))) for x in w)) for i, w in tokens]


@pytest.mark.parametrize("head", [1 << 20, 30])
def test_base_scores(docs, head):
    rows = [(i, prose(i, 60 + i)) for i in range(40)] + [(100 + i, t) for i, t in enumerate(ODD)] + [(None, "A B b"), (7, prose(7, 67)), (300, "É UP up")]
    got = sorted((r["doc_id"], r["held_out"], r["n_tokens"], r["n_known"], r["train_tokens"], round(r["base_score"], 6)) for r in lm_scoring.score(docs(rows), head).where("doc_id is not null").collect())
    want = sorted((*x[:5], round(x[5], 6)) for x in brute_base(rows) if x[0] is not None)
    assert got == want
    assert lm_scoring.score(docs([])).count() == 0


def test_bigrams_help_held_out_text(docs):
    pairs = defaultdict(list)
    r = random.Random(2)
    for i in range(200):
        pairs[i] = [r.randrange(200) for _ in range(2)]

    def walk(seed):
        g = random.Random(seed)
        x, out = 0, []
        for _ in range(300):
            x = g.choice(pairs[x])
            out.append(f"t{x}")
        return " ".join(out)

    got = lm_scoring.score(docs([(i, walk(i)) for i in range(200)])).where("held_out").agg(F.sum("score"), F.sum("base_score")).first()
    assert got[0] > got[1]


def test_filter_never_underestimates():
    h, n = K.mix(np.arange(1, 5001, dtype=K.U)), np.random.default_rng(1).integers(1, 4000, 5000).astype(K.U)
    bits, segments = 64 * 8000, 4
    data = np.zeros(segments * bits // 8, np.uint8)
    for s in range(segments):
        on, own = np.zeros(bits, bool), lm_scoring.segment_of(h, segments) == s
        lm_scoring.LogFrequencyFilter.mark(on, h[own], n[own])
        data[s * bits // 8:(s + 1) * bits // 8] = np.packbits(on, bitorder="little")
    f = lm_scoring.LogFrequencyFilter(data, segments, bits)
    assert (f.counts(h) >= lm_scoring.BASE ** lm_scoring.level_of(n) * 0.99).all()
    unseen = f.counts(K.mix(np.arange(10**6, 10**6 + 5000, dtype=K.U)))
    assert (unseen > 0).mean() < 0.05


def test_filter_over_the_broadcast_is_asked_by_segment(docs, monkeypatch):
    rows = [(i, prose(i, 60, 3000)) for i in range(120)] + [(500, None), (501, "")]
    told = lambda: sorted((r["doc_id"], r["n_tokens"], r["n_known"], round(r["base_score"], 6), round(r["score"], 6)) for r in lm_scoring.score(docs(rows)).collect())
    want = told()
    monkeypatch.setattr(lm_scoring, "MAX_BITS", 1 << 11)
    monkeypatch.setattr(lm_scoring, "ASKED", 5000)
    assert told() == want


def test_a_full_filter_ends_at_its_top_level():
    full = lm_scoring.LogFrequencyFilter(np.full(8, 255, np.uint8), 1, 64, 5)
    assert (full.levels(np.arange(9, dtype=K.U), np.zeros(9, np.int64)) == 5).all()


# Packing.
def test_packing_round_trip(docs):
    from tokenizers import Tokenizer

    from probcore import _tokenizer_assets

    tok = Tokenizer.from_file(_tokenizer_assets.path(packing.VOCABULARY))
    rows = [(i, prose(i, 30 + 37 * i)) for i in range(40)] + [(100 + i, t) for i, t in enumerate([*ODD, "x<|endoftext|>y", "\n\n  \t é🙂"])] + [(7, prose(7, 289)), (None, "n")]
    got = packing.pack(docs(rows)).toPandas()
    ids = {i: [*tok.encode(t or "", add_special_tokens=False).ids, 0] for i, t in rows}
    total = sum(len(ids[i]) for i, _ in rows)
    assert got.length.sum() == total and got.length.max() <= 2048
    for x in got.itertuples():
        own = ids[None if x.doc_id != x.doc_id else x.doc_id][x.start:x.start + x.length]
        assert zlib.crc32(np.array(own, "<u4").tobytes()) == x.ids_crc32 and len(own) == x.length
    for _, bin_ in got.sort_values("offset").groupby("sequence_id"):
        assert (bin_.offset.to_numpy() == np.concatenate([[0], bin_.length.cumsum().to_numpy()[:-1]])).all() and bin_.length.sum() <= 2048
    assert got.sequence_id.nunique() <= math.ceil(total / 2048) + 1
    assert packing.pack(docs([])).count() == 0


def test_cut_lengths():
    assert packing.cut_lengths(2048) == [2048] and packing.cut_lengths(2049) == [1, 2048] and packing.cut_lengths(5000) == [904, 2048, 2048] and packing.cut_lengths(1) == [1]


@pytest.mark.parametrize("seed", range(4))
def test_local_search_keeps_pieces_and_never_adds_bins(seed):
    r = random.Random(seed)
    lengths = Counter(r.choice((r.randint(1, 60), r.randint(30, 100))) for _ in range(400))
    fit = packing.best_fit(dict(lengths), 100)
    before, squares = fit.count(), sum(n * sum(c) ** 2 for c, n in fit.groups())
    done = packing.local_search(fit)
    assert done.count() <= before and sum(n * sum(c) ** 2 for c, n in done.groups()) >= squares
    assert sum((Counter({x: k * n for x, k in Counter(c).items()}) for c, n in done.groups()), Counter()) == lengths
    assert all(sum(c) <= 100 for c, _ in done.groups())


def test_bins_of_many_pieces_give_too():
    bins = packing.Bins(1000)
    for content in ((5,) * 100 + (7,) * 40, (990,), (210,)):
        bins.add(content, 1)
    done = packing.local_search(bins)
    assert done.count() == 2 and sum(n * sum(c) for c, n in done.groups()) == 1980
    assert packing._better((985, 3), (8, 7) + (2,) * 70, 1000) is not None


def test_local_search_empties_a_bin():
    bins = packing.Bins(10)
    for content in ((6, 2), (5, 3), (4,)):
        bins.add(content, 1)
    assert packing.local_search(bins).count() == 2


# Extraction.
LAYOUT = """<!DOCTYPE html><html><head><title>T {i}</title><style>p{{a}}</style></head><body><header><h1>Site</h1><a href="/x">Home {i}</a></header><nav><ul><li>Menu {i}</ul></nav>
<div class="cookie-notice">We use {i} cookies</div><aside>Side {i}</aside>{open}<h1>Title&nbsp;{i}</h1><p>First <b>bold {i}<br>para &amp; more.<p class="byline">Always the same</p><form><input><p>Sign up {i}</p></form>
<div class="ad">Buy {i}</div><p>Second   {i}
 para<script>var x="</p>";</script>.</p><!-- c -->{close}<section class="comments"><p>Nice {i}!</p></section><footer>&copy; {i}</footer></body></html>"""


@pytest.mark.parametrize("around", [("<article>", "</article>"), ("<main>", "</main>"), ('<div class="content">', "</div>")])
def test_main_text(spark, around):
    pages = [(i, f"http://h{i % 2}.example.com/{i}", LAYOUT.format(i=i, open=around[0], close=around[1])) for i in range(12)]
    pages += [(50, "http://alone.example.com/", LAYOUT.format(i=50, open="<article>", close="</article>")), (51, None, "<p>x &lt; y</p>"), (52, "http://h1.example.com/e", None), (53, "http://h1.example.com/f", ""), (54, "u", "plain text"), (3, pages[3][1], pages[3][2])]
    frame = spark.createDataFrame([(*p, "tree", "host") for p in pages], "page_id bigint, url string, html string, tree string, host string")
    got = [(r["page_id"], r["text"], r["n_chars"]) for r in html_extract.main_texts(frame).collect()]
    assert len(got) == len(pages) and all(n == len(t) for _, t, n in got)
    texts = dict((i, t) for i, t, _ in got)
    for i in range(12):
        assert texts[i] == f"Title {i}\nFirst bold {i} para & more.\nSecond {i} para."
    assert texts[50] == "Title 50\nFirst bold 50 para & more.\nAlways the same\nSecond 50 para."
    assert texts[51] == "x < y" and texts[52] == texts[53] == "" and texts[54] == "plain text"
    assert html_extract.main_texts(frame.limit(0)).count() == 0


def test_each_layout_of_a_host_keeps_its_own_text(spark):
    slug = lambda i: "".join("abcdefghij"[int(c)] for c in str(100 + i))
    bare = lambda i, n: f"Text {slug(i)} " + " ".join([f"word{i}"] * n)
    body = lambda i, n: f"<p>{bare(i, n)}</p>"
    page = lambda inner: f"<body><header><h1>Site</h1></header><nav>menu</nav>{inner}<footer>foot</footer></body>"
    rows, want = [], {}
    for i in range(40):
        url, kind = f"http://news.example.org/{i}", i % 8
        if kind == 0:
            inner, want[i] = f'<article class="review">{body(i, 20)}</article>', bare(i, 20)
        elif kind == 1:
            inner, want[i] = f'<article class="post" id="{slug(i)}">{body(i, 30)}</article>', bare(i, 30)
        elif kind == 2:
            inner, want[i] = f'<article class="parts">{body(i, 30)}</article><aside>advert {i}</aside><article class="parts">{body(i + 500, 9)}</article>', bare(i, 30) + "\n" + bare(i + 500, 9)
        elif kind == 3:
            url, inner, want[i] = None, f'<article class="{"a" if i % 16 == 3 else "b"}">{body(i, 12)}</article>', bare(i, 12)
        elif kind == 4:
            url, inner, want[i] = f"http://shop.example.org/{i}", f'<div class="offer">{body(i, 8)}</div><div class="price">{i}</div>', bare(i, 8)
        elif kind < 7:
            url, inner, want[i] = f"http://shop.example.org/{i}", f'<div class="story" id="{slug(i)}">{body(i, 90)}</div>', bare(i, 90)
        else:
            inner, want[i] = f'<article class="post">{body(i, 40)}</article>', bare(i, 40)
        rows.append((i, url, page(inner)))
    got = {r["page_id"]: r["text"] for r in html_extract.main_texts(spark.createDataFrame(rows, "page_id bigint, url string, html string")).collect()}
    assert got == want


def test_attributes_depth_and_quotes(spark):
    text = lambda s: html_extract.extract(s, lambda t: html_extract.chosen(t, t, html_extract.slots_of(t)))
    assert text("<p title=it's>a</p><p>b's</p>") == "a\nb's"
    assert text('<p class="x>Hello</p><p>you</p>') == "Hello\nyou"
    assert text("""<p a='>' b=">" c>x</p>""") == "x"
    deep = "<div>" * 5000 + "<p>inside</p>" + "</div>" * 5000
    frame = spark.createDataFrame([(i, "http://a.example.org/", deep) for i in range(4)], "page_id bigint, url string, html string")
    assert {r["text"] for r in html_extract.main_texts(frame).collect()} == {"inside"}


def test_constant_nodes_are_template_without_any_marks(spark, monkeypatch):
    """No article, no main, no class and no zone element: only alignment tells the frame from the text."""
    page = lambda i: f"<body><div><table><tr><td>Home</td><td>News</td></tr></table><h3>The Daily</h3><div><h2>Head {i}</h2><p>Body {i} one.</p><p>Body {i} two.</p><ul><li>All rights kept</li></ul></div></div></body>"
    rows = [(i, f"http://plain.example.org/{i}", page(i)) for i in range(8)]
    frame = spark.createDataFrame(rows, "page_id bigint, url string, html string")
    told = lambda: {r["page_id"]: r["text"] for r in html_extract.main_texts(frame).collect()}
    assert told() == {i: f"Head {i}\nBody {i} one.\nBody {i} two." for i in range(8)}
    alone = html_extract.extract(page(1), lambda t: html_extract.chosen(t, t, html_extract.slots_of(t)))
    assert "All rights kept" in alone


def test_tree_matching_aligns_optional_parts():
    tree = lambda s: html_extract.page_tree(html_extract.parse(s))
    a, b = tree("<div><p>1</p><ul><li>x</ul><table></table></div>"), tree("<div><p>2</p><table></table></div>")
    both = html_extract.merge(a, b)
    assert [c.label.split("|")[0] for c in both.children[0].children] == ["p", "ul", "table"]
    assert [c.n for c in both.children[0].children] == [2, 1, 2]
    assert html_extract.matching(a, b, {}) == 5


def test_given_pages(spark):
    from tests.conftest import SMALL

    pages = spark.read.parquet(f"{SMALL}/pages.parquet")
    got = {r["page_id"]: r["text"] for r in html_extract.main_texts(pages).collect()}
    for r in pages.collect():
        inner = re.search("<article>(.*)</article>", r["html"], re.S)[1]
        blocks = [" ".join(html.unescape(re.sub("<[^>]*>", "", b.replace("<br>", " "))).split()) for b in re.split("</?(?:p|h1)>", inner)]
        assert got[r["page_id"]] == "\n".join(b for b in blocks if b)


# Pipeline.
def test_pipeline_stages(spark):
    from tests.conftest import SMALL

    docs = spark.read.parquet(f"{SMALL}/documents.parquet")
    extra = docs.limit(1).unionByName(docs.limit(1).withColumn("doc_id", F.lit(None).cast("bigint"))).unionByName(spark.createDataFrame([(10**6, None, None, None, None), (10**6 + 1, "", "en", "s", 0)], docs.schema))
    now = docs.unionByName(extra)
    sizes = [now.count()]
    for name, stage in corpus_pipeline.STAGES:
        out = stage(spark, now, SMALL)
        if name != "best_fit_packing":
            assert out.columns == docs.columns
        sizes.append(out.count())
        now = out
    assert sizes[0] > sizes[1] > sizes[2] > sizes[3] == sizes[4] <= sizes[5]


def test_pipeline_on_an_empty_table(spark, tmp_path):
    from tests.conftest import SMALL

    empty = spark.read.parquet(f"{SMALL}/documents.parquet").limit(0)
    for _, stage in corpus_pipeline.STAGES:
        empty = stage(spark, empty, SMALL)
        assert empty.count() == 0


def test_a_chunk_that_asks_segments_is_no_larger_than_a_run(spark):
    """A worker's arrays grow with the text that it holds at once; both ways of scoring hold the same."""
    from probcore.llm import kernels, lm_scoring

    rows = spark.createDataFrame([(i, False, i, "word%d " % i * 30_000) for i in range(12)], "doc_id long, held_out boolean, row long, text string").coalesce(1)
    sizes = [sum(map(len, r["text"])) for r in lm_scoring.chunked(rows).collect()]
    assert sum(sizes) == sum(len("word%d " % i) * 30_000 for i in range(12)) and max(sizes) <= kernels.CHUNK
