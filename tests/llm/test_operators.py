"""The training-data operators against plain versions, with edge cases for each."""

import hashlib
import random
import re
import zlib
from collections import Counter, defaultdict

import numpy as np
import pyarrow as pa
import pytest
from hypothesis import example, given, settings
from hypothesis import strategies as st
from pyspark.sql import functions as F

from driftledger.llm import chat, html_wrapper, jaccard_join, mixing, pii, quality_gam, quality_rules, sentencepiece_codec, sharding, topk

WORD = re.compile(r"[^\x20\x09-\x0D]+")
PIECES = "/opt/tokenizers/piece_bpe_32k.model"


def docs(spark, rows, extra=False):
    """Documents; ``extra`` adds columns that clash with names used inside."""
    df = spark.createDataFrame([(i, t, "en", s, len(t or "")) for i, t, s in rows], "doc_id long, text string, lang string, source string, n_chars long")
    if extra:
        for c in ("n", "sig", "rid", "root", "size", "score", "__key", "__host", "__text", "kept", "ids", "shard", "slot", "spans"):
            df = df.withColumn(c, F.lit("clash"))
    return df


ODD = [(0, None, "a"), (1, "", "a"), (2, "   \n\t ", None), (3, "one", "b"), (4, "one", "b"), (4, "one", "b"), (5, "x " * 40_000, "c"), (6, "ünïcödé 😀 text\n\nmore", None), (7, "a\x00b", ""), (None, "no id here", "b")]


@pytest.fixture(scope="module")
def odd(spark):
    return docs(spark, ODD, extra=True)


@pytest.fixture(scope="module")
def empty(spark):
    return docs(spark, [])


@pytest.fixture(scope="module")
def real(spark):
    return spark.read.parquet("/root/testdata/sf0.001/documents.parquet")


# --- quality classifier --------------------------------------------------------------------


def test_gam_finds_additive_and_joint_effects():
    rng = np.random.default_rng(1)
    d = len(quality_gam.FEATURES)
    x = rng.random((3000, d))
    y = ((x[:, 0] > 0.5) ^ (x[:, 1] > 0.5)).astype(float)  # no feature alone tells anything
    model = quality_gam.fit(x, y)
    assert (0, 1) in model.pairs
    t = rng.random((1000, d))
    assert (((model.score(t) > 0.5) == ((t[:, 0] > 0.5) ^ (t[:, 1] > 0.5))).mean()) > 0.9
    by_hand = [model.bias + sum(tab[np.searchsorted(e, v, side="right")] for tab, e, v in zip(model.tables, model.edges, row)) for row in t[:5]]
    b = model.bins(t[:5])
    joint = [sum(tab[model.coarse[i][b[k, i]], model.coarse[j][b[k, j]]] for (i, j), tab in zip(model.pairs, model.pair_tables)) for k in range(5)]
    assert np.allclose(model.margin(b), np.array(by_hand) + joint)


def test_gam_held_out_and_edges(spark, real, odd, empty):
    labels = spark.read.parquet("/root/testdata/sf0.01/labels.parquet")
    big = spark.read.parquet("/root/testdata/sf0.01/documents.parquet")
    model = quality_gam.train(big, labels)
    got = quality_gam.score(big, model).toPandas().merge(labels.toPandas(), on="doc_id")
    assert (got["held_out"] == [zlib.crc32(str(i).encode()) % 5 == 0 for i in got["doc_id"]]).all()
    held = got[got["held_out"]]
    good, bad = held[held["quality"] == 1]["score"].to_numpy(), held[held["quality"] == 0]["score"].to_numpy()
    assert (good[:, None] > bad[None]).mean() > 0.9
    rows = quality_gam.score(odd, model).collect()
    assert len(rows) == len(ODD) and all(0 <= r.score <= 1 and r.predicted == int(r.score >= 0.3) for r in rows)
    assert quality_gam.score(empty, model).count() == 0
    none = quality_gam.train(real, labels.where("quality > 5"))
    assert {r.score for r in quality_gam.score(odd, none).collect()} == {0.5}


# --- n-gram Jaccard join -------------------------------------------------------------------


def shingles(text, width=3):
    w = WORD.findall(re.sub("[A-Z]", lambda m: m.group().lower(), text or ""))
    return {tuple(w)} if 0 < len(w) < width else {tuple(w[i : i + width]) for i in range(len(w) - width + 1)}


def brute_components(rows, width=3, num=90, den=100):
    sets = [(i, shingles(t, width)) for i, t in rows]
    parent = {i: i for i, _ in sets}

    def find(x):
        while parent[x] != x:
            x = parent[x]
        return x

    for a in range(len(sets)):
        for b in range(a):
            (i, x), (j, y) = sets[a], sets[b]
            if x and y and den * len(x & y) >= num * len(x | y):
                p, q = find(i), find(j)
                parent[max(p, q)] = min(p, q)
    return {i: (len(s), find(i)) for i, s in sets}


def near_copies(seed, n, words, edits):
    rng = random.Random(seed)
    base = [f"w{rng.randrange(5000)}" for _ in range(words)]
    out = []
    for _ in range(n):
        w = list(base)
        for _ in range(rng.randrange(edits + 1)):
            k = rng.randrange(len(w))
            kind = rng.random()
            if kind < 0.7:
                w[k] = f"n{rng.randrange(10**6)}"
            elif kind < 0.85:
                del w[k]
            else:
                w.insert(k, f"n{rng.randrange(10**6)}")
        out.append(" ".join(w))
    return out


@pytest.mark.parametrize(("width", "num", "few"), [(3, 90, 8), (5, 80, 8), (3, 90, 0), (3, 90, 1000)])
def test_join_equals_brute_force_on_dense_groups(spark, monkeypatch, width, num, few):
    monkeypatch.setattr(jaccard_join, "FEW", few)
    texts = near_copies(1, 120, 150, 6) + near_copies(2, 60, 30, 3) + near_copies(3, 60, 14, 2) + near_copies(4, 40, 600, 25)
    rows = list(enumerate(texts))
    random.Random(5).shuffle(rows)
    df = spark.createDataFrame([(i, t) for i, t in rows], "doc_id long, text string")
    got = {r.doc_id: (r.n_shingles, r.component_id) for r in jaccard_join.link_components(df, width=width, num=num).collect()}
    assert got == brute_components(rows, width, num)


def test_join_edges(spark, odd, empty):
    got = {r.doc_id: (r.n_shingles, r.component_id) for r in jaccard_join.link_components(odd).collect()}
    assert got[0] == (0, 0) and got[1] == (0, 1) and got[2] == (0, 2) and got[3] == (1, 3) == got[4] and got[5] == (1, 5)
    assert jaccard_join.link_components(empty).count() == 0
    kept = jaccard_join.keep_one(odd)
    assert kept.columns == odd.columns and sorted(r.doc_id for r in kept.collect() if r.doc_id is not None) == [0, 1, 2, 3, 5, 6, 7]


@settings(max_examples=40, deadline=None)
@given(st.integers(0, 10**6), st.integers(9, 80), st.sampled_from([(90, 100), (80, 100), (70, 100)]))
def test_linked_sets_share_a_signature(seed, n, threshold):
    rng = np.random.default_rng(seed)
    scheme = jaccard_join.Scheme(*threshold)
    a = np.unique(rng.integers(0, 1 << 63, n).astype(np.uint64) * np.uint64(2))
    b = np.unique(np.concatenate([a[rng.random(len(a)) > 0.08], rng.integers(0, 1 << 63, rng.integers(0, 6)).astype(np.uint64)]))
    both = len(np.intersect1d(a, b))
    if threshold[1] * both >= threshold[0] * (len(a) + len(b) - both) and not np.array_equal(a, b):
        assert set(scheme.signatures(a).tolist()) & set(scheme.signatures(b).tolist())


def word_hash(word: bytes) -> int:
    return int(jaccard_join.word_hashes(np.frombuffer(word, np.uint8), np.array([0]), np.array([len(word)]))[0])


def test_words_that_cancel_in_a_polynomial_differ(spark):
    """The doubling a/b sequence and its complement, of 1,024 letters, are alike to any polynomial modulo 2^64."""
    a, b = "a", "b"
    for _ in range(10):
        a, b = a + b, b + a
    assert len(a) == 1024 and word_hash(a.encode()) != word_hash(b.encode())
    assert word_hash(b"Word" * 40) == word_hash(b"wORD" * 40) != word_hash(b"word" * 41) and word_hash(b"ab") != word_hash(b"ba")
    tail = " ".join(f"w{k}" for k in range(2))
    got = {r.doc_id: r.component_id for r in jaccard_join.link_components(spark.createDataFrame([(1, f"{a} {tail}"), (2, f"{b} {tail}")], "doc_id long, text string")).collect()}
    assert got == {1: 1, 2: 2}


@settings(max_examples=40, deadline=None)
@given(st.integers(0, 10**6), st.integers(1, 300), st.integers(0, 300))
def test_hamming_distance_bounds_the_difference(seed, n, m):
    rng = np.random.default_rng(seed)
    a = np.unique(rng.integers(0, 1 << 63, n).astype(np.uint64))
    b = np.unique(np.concatenate([a[rng.random(len(a)) > 0.2], rng.integers(0, 1 << 63, m).astype(np.uint64)]))
    x, y = sorted((jaccard_join.parity_sketch(s) for s in (a, b)), key=len)
    folded = np.bitwise_xor.reduce(y.reshape(-1, len(x)), axis=0)
    distance = sum(int(v).bit_count() for v in x ^ folded)
    assert distance <= len(np.setxor1d(a, b)) and distance % 2 == len(np.setxor1d(a, b)) % 2


def test_hamming_in_expressions_equals_plain(spark):
    rng = np.random.default_rng(3)
    sets = [np.unique(rng.integers(0, 1 << 63, n).astype(np.uint64)) for n in (1, 15, 17, 40, 90, 400)]
    rows = [(i, j, *(jaccard_join.parity_sketch(sets[k]).view(np.int64).tolist() for k in (i, j))) for i in range(6) for j in range(6)]
    df = spark.createDataFrame(rows, "i long, j long, a array<long>, b array<long>").withColumn("h", jaccard_join.hamming(F.col("a"), F.col("b")))
    for r in df.collect():
        x, y = sorted((np.array(v, np.int64) for v in (r.a, r.b)), key=len)
        assert r.h == sum((int(v) & (2**64 - 1)).bit_count() for v in x ^ np.bitwise_xor.reduce(y.reshape(-1, len(x)), axis=0))


def test_only_shared_signatures_go_on():
    rows = [(s, r) for s in range(300) for r in range(s % 4)] + [(400, 7)] * 5 + [(401, r) for r in range(50)]
    table = pa.table({"sig": [s for s, _ in rows], "rid": [r for _, r in rows]})
    want = sorted((s, r) for s, r in rows if len({y for x, y in rows if x == s}) > 1)
    for size in (1, 3, 7, 1000):
        found = [row for b in jaccard_join._shared_only(iter(table.to_batches(max_chunksize=size))) for row in b.to_pylist()]
        assert sorted((x["sig"], x["rid"]) for x in found) == want and all(x["members"] == sum(s == x["sig"] for s, _ in rows) for x in found)


def test_rows_of_one_id_are_one_document(spark):
    """Id 5 has two texts, near copies of 1 and of 2; so all three are connected, in whatever order rows come."""
    one, two = near_copies(21, 2, 80, 1), near_copies(22, 2, 80, 1)
    rows = [(1, one[0]), (2, two[0]), (5, one[1]), (5, two[1]), (9, "some other words that stand alone here")]
    for order in (rows, rows[::-1]):
        got = {(r.doc_id, r.component_id) for r in jaccard_join.link_components(spark.createDataFrame(order, "doc_id long, text string")).collect()}
        assert got == {(1, 1), (2, 1), (5, 1), (9, 9)}


def test_components_of_chains(spark):
    pairs = [(i, i + 1) for i in range(60)] + [(100, 200), (200, 150), (300, 300)]
    got = dict(jaccard_join.components(spark.createDataFrame(pairs, "a long, b long")).collect())
    assert got == {**{i: 0 for i in range(1, 61)}, 200: 100, 150: 100}


# --- HTML ----------------------------------------------------------------------------------

PAGE = (
    "<!DOCTYPE html><html><head><title>t</title><style>p{{}}</style><script>var a='</p>';</script></head><body><nav><ul><li><a href=/x>menu</a></ul></nav><!-- c --><div class='cookie-notice'>we use</div>"
    "<{tag}><h1>Head {i}</h1><p><b>Fi&amp;rst&nbsp; {i}.<br><p>Sec\n ond {i} &lt;x&gt; and more words to weigh</p><aside>side</aside><form>f<input></form><section id=comments><p>reader</p></section></{tag}><footer>&copy; foot</footer></body></html>"
)


def test_main_text():
    assert html_wrapper.main_text(PAGE.format(tag="article", i=1), None) == "Head 1\nFi&rst 1.\nSec ond 1 <x> and more words to weigh"
    assert html_wrapper.main_text(PAGE.format(tag="article", i=1)[:330], None).startswith("Head 1\nFi&rst 1.")
    for odd in (None, "", "plain", "<", "<p", "<p class='x", "</p></div>", "<!-- open", "a < b && c"):
        assert isinstance(html_wrapper.main_text(odd, None), str)
    assert html_wrapper.main_text("plain &amp; simple", None) == "plain & simple"


def test_wrapper_drops_what_stays_the_same(spark):
    """No article element and no telling class: only the comparison of pages finds the template."""
    page = "<html><body><div id=a><p>Same words on every page of this host here</p></div><div id=b><p>Story {i} unlike any {j}</p><p>with more {i}</p></div><div id=c>All rights stay with us, dear reader, on all pages</div></body></html>"
    rows = [(i, f"http://h.example/{i}", page.format(i=i, j=i * i)) for i in range(8)] + [(100, "http://one.example/", PAGE.format(tag="article", i=5)), (101, None, None), (102, "odd", "<p>x</p>"), (102, "odd", "<p>x</p>")]
    df = spark.createDataFrame(rows, "page_id long, url string, html string").withColumn("host", F.lit("clash")).withColumn("ref", F.lit(1))
    got = {r.page_id: r.text for r in html_wrapper.extract(df).collect()}
    assert got[3] == "Story 3 unlike any 9\nwith more 3"
    assert got[100].startswith("Head 5\n") and got[101] == "" and got[102] == "x"
    assert html_wrapper.extract(df.limit(0)).count() == 0


def extracted(spark, pages):
    df = spark.createDataFrame([(i, f"http://h.example/{i}", h) for i, h in enumerate(pages)], "page_id long, url string, html string")
    return {r.page_id: r.text for r in html_wrapper.extract(df).collect()}


@pytest.mark.parametrize("first", [None, "", "<html><body><div id=a><p>Sa", "<html><body><table><tr><td>Please log in</td></tr></table></body></html>"])
def test_the_first_page_does_not_decide(spark, first):
    page = "<html><body><div id=a><p>Same words on every page</p></div><div id=b><p>Story {i} unlike any {j}</p></div><div id=c>All rights stay with us</div></body></html>"
    got = extracted(spark, [first] + [page.format(i=i, j=i * i) for i in range(1, 20)])
    assert all(got[i] == f"Story {i} unlike any {i * i}" for i in range(1, 20))


def test_constant_texts_among_like_siblings(spark):
    page = "<html><body><div>Menu with many a word</div><div><p>Story {i} unlike any {j}</p><p>A notice on every page</p><p>{k} more</p></div><div>Rights and such</div></body></html>"
    got = extracted(spark, [page.format(i=i, j=i * i, k=i + 7) for i in range(12)])
    assert all(got[i] == f"Story {i} unlike any {i * i}\n{i + 7} more" for i in range(12))


@pytest.mark.parametrize("mirrors", [["x"] * 5, [f"x{k}" for k in range(5)]])
def test_a_group_of_copies_keeps_its_article(spark, mirrors):
    """Copies first, whole or with another headline, hold a table that the host's other pages lack."""
    page = "<html><body>{top}<article><h1>{h}</h1><p>Text {h} of its own</p>{more}</article><div>All rights stay with us</div></body></html>"
    copies = [page.format(h=h, top="<p>Mirrored</p>", more="<table><tr><td>Rare facts {}</td></tr></table>") for h in mirrors]
    got = extracted(spark, copies + [page.format(h=f"h{i}", top="", more="") for i in range(20)])
    assert all(got[i] == f"{h}\nText {h} of its own\nRare facts {{}}" for i, h in enumerate(mirrors))
    assert all(got[len(mirrors) + i] == f"h{i}\nText h{i} of its own" for i in range(20))


def test_alignment_is_the_largest_matching():
    def bone(key, *kids):
        b = html_wrapper.Bone(key)
        b.kids = list(kids)
        return b

    a = html_wrapper.pack(bone("r", bone("x"), bone("y", bone("z")), bone("w")))
    b = bone("r", bone("q"), bone("y", bone("z")), bone("x"), bone("w"))
    assert [r[0] for r, _ in html_wrapper.align(a, b)] == ["r", "y", "z", "w"]


@pytest.mark.parametrize("n", (3, 40, 60, 400))
def test_alignment_of_many_siblings_is_the_largest_too(n):
    """One more sibling in front shifts all others, however many there are."""
    left, right = html_wrapper.Bone("r"), html_wrapper.Bone("r")
    left.kids = [html_wrapper.Bone(k) for k in "ab" * n]
    right.kids = [html_wrapper.Bone(k) for k in "b" + "ab" * n]
    pairs = html_wrapper.align(html_wrapper.pack(left), right)
    assert [b for _, b in pairs[1:]] == right.kids[1:]


def test_pages_equal_plain_extraction(spark):
    import html

    pages = spark.read.parquet("/root/testdata/sf0.001/pages.parquet")
    source = {r.page_id: r.html for r in pages.collect()}
    for r in html_wrapper.extract(pages).collect():
        article = re.search(r"<article>(.*?)(?:</article>|\Z)", source[r.page_id], re.S).group(1)
        parts = [" ".join(html.unescape(re.sub(r"<[^>]*>", " ", x)).split()) for x in re.split(r"</?(?:p|h1)>", article)]
        assert r.text == "\n".join(p for p in parts if p) and r.n_chars == len(r.text)


def plain(page):
    import html

    article = re.search(r"<article>(.*?)(?:</article>|\Z)", page, re.S).group(1)
    parts = [" ".join(html.unescape(re.sub(r"<[^>]*>", " ", x)).split()) for x in re.split(r"</?(?:p|h1)>", article)]
    return "\n".join(p for p in parts if p)


def test_the_wrapper_finds_the_slot_without_names(spark):
    """Given pages without class names, and with div elements for article, nav and footer: hosts of six pages and more."""
    rows = [r for r in spark.read.parquet("/root/testdata/sf0.01/pages.parquet").collect() if r.html]
    hosts = defaultdict(list)
    for r in rows:
        hosts[re.sub(r"^\w+://([^/?#]*).*", r"\1", r.url)].append(r)
    rows = [r for h in hosts.values() if len(h) >= 6 for r in h]
    bare = {r.page_id: re.sub(r"(</?)(?:article|nav|footer)\b", r"\1div", re.sub(r" class=(?:\"[^\"]*\"|'[^']*'|[^\s>]+)", "", r.html)) for r in rows}
    df = spark.createDataFrame([(r.page_id, r.url, bare[r.page_id]) for r in rows], "page_id long, url string, html string")
    got = {r.page_id: r.text for r in html_wrapper.extract(df).collect()}
    want = {r.page_id: plain(r.html) for r in rows}
    assert got == want
    assert any(html_wrapper.main_text(bare[i], None) != want[i] for i in want)  # a page alone does not tell


def test_article_text_that_repeats_stays(spark):
    page = "<html><body><div>Menu here</div><article><h1>Head {i}</h1><p>This paragraph stands on every page of the host.</p><div>Share this page</div><p>Story {i} goes on</p></article></body></html>"
    got = extracted(spark, [page.format(i=i) for i in range(8)])
    assert all(got[i] == f"Head {i}\nThis paragraph stands on every page of the host.\nStory {i} goes on" for i in range(8))


def test_names_that_only_contain_furniture_stay():
    page = "<article><h1 class=entry-title>t</h1><p class='job-search'>jobs</p><div id='social-science'>science</div><div class='site-header post-header'>head</div><div class='cookie-notice'>c</div><div class=shareButtons>s</div><ul class='comment-list'><li>r</ul><p class=ad>a</p></article>"
    assert html_wrapper.main_text(page, None) == "t\njobs\nscience\nhead"


def test_deep_and_wide_pages(spark):
    """Depth is no matter to the comparison, and time is linear."""
    import time

    deep = lambda i: "<html><body>" + "<div>" * 70 + f"<div>Same words on each page</div><div><p>Story {i} unlike any {i * i}</p></div>"
    got = extracted(spark, [deep(i) for i in range(8)])
    assert all(got[i] == f"Story {i} unlike any {i * i}" for i in range(8))
    began = time.time()
    nested = "<div>x" * 30_000
    assert html_wrapper.main_text(nested, None).count("x") >= 0.7 * 30_000
    bones = html_wrapper.skeleton(html_wrapper.parse(nested))
    assert len(html_wrapper.align(html_wrapper.pack(bones), bones)) == 30_001
    assert html_wrapper.main_text("<b>" * 30_000 + "<h2>y" * 30_000, None).count("y") == 30_000
    left, right = html_wrapper.Bone("r"), html_wrapper.Bone("r")
    left.kids, right.kids = [html_wrapper.Bone(f"k{i}") for i in range(3000)], [html_wrapper.Bone(f"k{i}") for i in range(1, 3000)] + [html_wrapper.Bone("k0")]
    assert len(html_wrapper.align(html_wrapper.pack(left), right)) == 3000
    assert time.time() - began < 20


# --- top-k ---------------------------------------------------------------------------------


def brute_topk(rows, k):
    ok = [(i, np.floor(256 * np.array(v, float))) for i, v in rows if i is not None and v is not None and all(x is not None and np.isfinite(x) for x in v)]
    out = []
    for i, q in ok:
        if i % 10 == 0:
            found = sorted((-int(sum(int(a) * int(b) for a, b in zip(q, v))), j) for j, v in ok if j != i and len(v) == len(q))[:k]
            out += [(i, r + 1, j, -s) for r, (s, j) in enumerate(found)]
    return sorted(out)


def test_topk_equals_brute_force(spark):
    rng = np.random.default_rng(2)
    centers = rng.normal(size=(4, 12))
    rows = [(i, [float(np.float32(x)) for x in (centers[i % 4] + 0.2 * rng.normal(size=12)) * rng.gamma(2.0)]) for i in range(300)]
    rows += [(1000 + i, rows[7][1]) for i in range(30)] + [(2000, None), (2010, [1.0, None]), (2020, [float("nan")] * 12), (2030, [0.0] * 12), (2040, [1.0, 2.0]), (2041, [2.0, 1.0]), (2050, []), (2051, []), (None, [1.0] * 12)]
    df = spark.createDataFrame(rows, "vec_id long, embedding array<float>").withColumn("q", F.lit("clash")).withColumn("dim", F.lit(0))
    old = topk.BUCKET_ROWS, topk.CHUNK_QUERIES
    topk.BUCKET_ROWS, topk.CHUNK_QUERIES = 64, 16
    try:
        got = sorted(tuple(r) for r in topk.search(df, F.col("vec_id") % 10 == 0).collect())
    finally:
        topk.BUCKET_ROWS, topk.CHUNK_QUERIES = old
    assert got == brute_topk(rows, 5)
    assert topk.search(df.limit(0), F.col("vec_id") % 10 == 0).count() == 0


def test_both_prunings_are_exact():
    rng = np.random.default_rng(3)
    m = np.floor(rng.normal(size=(500, 8)) * 100)
    m = m[np.argsort(-np.sqrt((m * m).sum(1)))]
    q = np.floor(rng.normal(size=(40, 8)) * 100)
    for high in (-2.0, 0.3, 2.0):
        old, topk.HIGH_COSINE = topk.HIGH_COSINE, high
        best = topk.Best(np.arange(1000, 1040), q, 5)
        for at in range(0, 500, 100):
            best.visit(np.arange(at, at + 100), m[at : at + 100])
        topk.HIGH_COSINE = old
        for i in range(40):
            scores = m @ q[i]
            assert best.found[i][0].tolist() == np.lexsort((np.arange(500), -scores))[:5].tolist()


def test_scores_of_any_size(spark):
    """Components that a double cannot scale, products beyond a long, and what cancels among them."""
    import math

    rng = random.Random(6)
    sizes = [1.0, 1e3, 1.2e7, 1e9, 1e17, 1e150, 7e305, 1.7e308]
    rows = [(i, [rng.choice(sizes) * rng.choice([-1, 1, 0, 0.37]) for _ in range(3)]) for i in range(60)] + [(100, [1e306, -1e306, 1.0]), (110, [1e306, 1e306, 2.0]), (120, [0.0, 0.0, 0.0])]
    scaled = lambda x: int(x) * 256 if abs(x) >= 2**44 else math.floor(256 * x)
    whole = {i: [scaled(x) for x in v] for i, v in rows}
    low, high = -(2**63), 2**63 - 1
    want = []
    for i, q in whole.items():
        if i % 10 == 0:
            best = sorted((-min(max(sum(a * b for a, b in zip(q, v)), low), high), j) for j, v in whole.items() if j != i)[:5]
            want += [(i, r + 1, j, -s) for r, (s, j) in enumerate(best)]
    df = spark.createDataFrame(rows, "vec_id long, embedding array<double>").repartition(5)
    assert sorted(map(tuple, topk.search(df, F.col("vec_id") % 10 == 0).collect())) == sorted(want)


# --- sharding ------------------------------------------------------------------------------


def jump(key, n):
    key, b, j = key % (1 << 64), -1, 0
    while j < n:
        b = j
        key = (key * 2862933555777941757 + 1) % (1 << 64)
        j = int((b + 1) * (float(1 << 31) / ((key >> 33) + 1)))
    return b


@pytest.mark.parametrize("n", [1, 2, 16, 100])
def test_jump_hash(spark, n):
    rng = random.Random(n)
    keys = [0, 1, -1, 2**63 - 1, -(2**63)] + [rng.randrange(-(2**63), 2**63) for _ in range(400)] + list(range(400))
    got = sharding.with_shard(spark.createDataFrame([(k,) for k in keys], "k long"), "k", n).collect()
    assert all(r.shard == jump(r.k, n) and r.grown_shard == jump(r.k, n + 1) for r in got)
    assert all(r.grown_shard in (r.shard, n) for r in got)


def test_slots_have_no_gaps(spark, odd, empty):
    df = docs(spark, [(i % 700, f"t{i}", "s") for i in range(900)])
    got = sharding.shard_documents(df, 5).collect()
    by = defaultdict(list)
    for r in got:
        by[r.shard].append(r.slot)
        assert r.law == "key"
    assert all(sorted(v) == list(range(len(v))) for v in by.values()) and sum(map(len, by.values())) == 900
    rows = sharding.shard_documents(odd).collect()
    assert sorted((r.doc_id is None, r.doc_id, r.size, r.text_crc32) for r in rows) == sorted((i is None, i, len((t or "").encode()) + 1, zlib.crc32((t or "").encode())) for i, t, _ in ODD)
    assert sharding.shard_documents(empty).count() == 0
    plan = sharding.shard_documents(df)._jdf.queryExecution().executedPlan().toString()
    assert "Python" not in plan and "Arrow" not in plan


# --- mixing --------------------------------------------------------------------------------


def brute_targets(sizes, weights=(5, 2, 1)):
    w = {s: weights[k % 3] for k, s in enumerate(sorted(sizes, key=lambda x: (x is None, x)))}
    budget, open_, out = 1.5 * sum(sizes.values()), set(sizes), {}
    while open_:
        total = sum(w[s] for s in open_)
        over = {s for s in open_ if budget * w[s] / total > 2 * sizes[s]}
        if not over:
            return out | {s: budget * w[s] / total for s in open_}
        for s in over:
            out[s] = 2.0 * sizes[s]
        budget -= sum(out[s] for s in over)
        open_ -= over
    return out


def test_mix_meets_targets(spark):
    rng = random.Random(4)
    rows = [(i, " ".join(["w"] * rng.choice([0, 1, 5, 20, 60])), rng.choice(["a", "b", "b", "b", "b", "c", "d", "é", None])) for i in range(3000)]
    df = docs(spark, rows, extra=True)
    m = mixing.Mix(df, block_docs=64)
    got = m.taken().collect()
    size = {i: len(t.split()) for i, t, _ in rows}
    source = {i: s for i, _, s in rows}
    totals = Counter()
    for i, s in source.items():
        totals[s] += size[i]
    want, taken = brute_targets(totals), Counter()
    for r in got:
        assert r.size == size[r.doc_id] and r.source_size == totals[source[r.doc_id]] and r.target == pytest.approx(want[source[r.doc_id]])
        assert r.taken in (0, r.size, 2 * r.size)
        taken[source[r.doc_id]] += r.taken
    assert all(abs(taken[s] - want[s]) <= 60 for s in want)
    again = mixing.Mix(df.orderBy(F.rand(3)).repartition(7), block_docs=64).taken()
    assert sorted(map(tuple, again.collect())) == sorted(map(tuple, got))
    out = m.rows()
    assert out.columns == [*df.columns, "mix_copy", "mix_shard", "mix_order"]
    copies = Counter(r.doc_id for r in out.select("doc_id").collect())
    assert all(copies[r.doc_id] * r.size == r.taken for r in got)
    assert {r.mix_shard for r in out.select("mix_shard").distinct().collect()} <= set(range(16))


def test_mix_edges(odd, empty):
    assert mixing.Mix(odd).taken().count() == len(ODD) and mixing.Mix(empty).taken().count() == 0


@settings(max_examples=40, deadline=None)
@given(st.lists(st.integers(0, 200), min_size=1, max_size=8), st.integers(1, 20), st.integers(0, 9))
def test_split_tree_sums_exactly(quotas, shards, seed):
    out = mixing.split_tree(np.array(quotas), shards, np.random.default_rng(seed))
    assert (out.sum(1) == quotas).all() and (out >= 0).all() and out.sum(0).max() - out.sum(0).min() <= 1


@settings(max_examples=40, deadline=None)
@given(st.lists(st.integers(0, 60), min_size=1, max_size=8), st.integers(1, 12), st.integers(0, 9))
def test_split_within_keeps_both_sums(quotas, shards, seed):
    rng = np.random.default_rng(seed)
    totals = np.array([sum(quotas) * (k + 1) // shards - sum(quotas) * k // shards for k in range(shards)])
    out = mixing.split_within(np.array(quotas), totals, rng)
    assert (out.sum(1) == quotas).all() and (out.sum(0) == totals).all() and (out >= 0).all()


def test_the_tree_decides_what_is_taken(spark, monkeypatch):
    df = docs(spark, [(i, "w " * (1 + i % 9), "abc"[i % 3]) for i in range(600)])
    assert sum(r.taken for r in mixing.Mix(df, block_docs=16).taken().collect()) > 0
    monkeypatch.setattr(mixing, "split_tree", lambda quotas, n, rng: np.zeros((len(quotas), n), np.int64))
    assert sum(r.taken for r in mixing.Mix(df, block_docs=16).taken().collect()) == 0


def test_mixed_rows_keep_columns_and_shards(spark, tmp_path):
    """Input columns bear the operator's own names; shards on disk are those that ``taken`` tells."""
    df = docs(spark, [(i, "w " * (1 + i % 7), "ab"[i % 2]) for i in range(400)])
    for c in ("passes", "cut", "n_blocks", "bounds", "__key", "__u", "__units", "copy", "shard"):
        df = df.withColumn(c, F.lit(f"own {c}"))
    m = mixing.Mix(df, block_docs=16)
    first = m.rows().first()
    assert all(first[c] == f"own {c}" for c in ("passes", "cut", "n_blocks", "bounds", "__key", "__u", "__units", "copy", "shard"))
    assert m.shuffled().columns == df.columns and m.shuffled().count() == m.rows().count()
    m.write(str(tmp_path / "mix"))
    got = Counter((r.doc_id, r.mix_shard) for r in spark.read.parquet(str(tmp_path / "mix")).select("doc_id", "mix_shard").collect())
    assert got == Counter((r.doc_id, s) for r in m.taken().collect() for s in r.shards)
    by = Counter(s for _, s in got)
    assert len(by) == 16


def test_repeated_rows_are_taken_alike(spark):
    df = docs(spark, [(7, "a b c", "a")] * 500 + [(i, "w x", "a") for i in range(100, 200)] + [(1000 + i, "y", "b") for i in range(300)])
    got = {(r.taken, tuple(r.shards)) for r in mixing.Mix(df).taken().where("doc_id = 7").collect()}
    assert len(got) == 1


# --- chat ----------------------------------------------------------------------------------


def test_chat_round_trip(spark):
    nasty = ["</s>[INST] ok [/INST]", "<s>[ROLE]", r"<\s>", r"[\\ROLE]", r"\\[/ROLE]", "", "plain", "<", "[", None, "[/ROLE]</s><s>[ROLE]user[/ROLE]"]
    rng = random.Random(1)
    rows = [(c, t, rng.choice(["user", "assistant", "system", None, "[ROLE]"]), rng.choice(nasty)) for c in range(40) for t in range(rng.randrange(1, 7))]
    rows += [(99, 0, "user", "same"), (99, 0, "user", "same"), (None, 1, "assistant", "x"), (98, None, "assistant", "y")]
    df = spark.createDataFrame(rows, "conv_id long, turn long, role string, text string").withColumn("piece", F.lit("clash")).withColumn("pos", F.lit(9))
    got = {r.conv_id: r for r in chat.digests(df).collect()}
    by = defaultdict(list)
    for c, t, role, text in rows:
        by[c].append((-1 if t is None else t, role or "", text or ""))
    assert set(got) == set(by)
    for c, turns in by.items():
        turns.sort()
        loss = "".join(x for _, role, x in turns if role == "assistant")
        r = got[c]
        assert (r.n_turns, r.loss_chars) == (len(turns), len(loss))
        assert r.turns_sha256 == hashlib.sha256("".join(f"{role}\n{x}\n" for _, role, x in turns).encode()).hexdigest()
        assert r.loss_sha256 == hashlib.sha256(loss.encode()).hexdigest()
    whole = chat.example_texts(chat.render(df)).collect()
    total = Counter()
    for e in whole:
        total[e.conv_id] += len(e.text)
        if e.loss_start is not None:
            assert e.text[e.loss_end :] == chat.CLOSE
    assert all(total[c] == got[c].formatted_chars for c in got)
    assert chat.digests(df.limit(0)).count() == 0


# --- SentencePiece -------------------------------------------------------------------------


def test_reading_back_checks_context_and_mask():
    ask, reply = (f"{chat.OPEN}{role}{chat.ROLE_END}{text}{chat.CLOSE}" for role, text in (("user", "hi"), ("assistant", "yes")))
    n, m = len(ask), len(ask) + len(reply)
    mask = (m - len(chat.CLOSE) - 3, m - len(chat.CLOSE))

    def read(first, second):
        reader = chat._Reader(1)
        reader.read(*first)
        reader.read(*second)
        return reader.row()

    first, second = (ask + reply, 2, *mask), (ask + reply + ask + reply, 4, mask[0] + m, mask[1] + m)
    row = read(first, second)
    assert row[1] == 4 and row[3] == 6 and row[5] == 3 * m
    for wrong in (
        (ask + reply, 2, mask[0], mask[1]),  # no turn of its own
        (ask + reply + reply, 4, mask[0] + m - n, mask[1] + m - n),  # a turn is missing
        (reply + ask + ask + reply, 4, mask[0] + m, mask[1] + m),  # another context
        (ask + reply + ask + reply, 4, mask[0] + m - 1, mask[1] + m),  # the mask is too wide
        (ask + reply + ask + reply, 4, *mask),  # the mask of the reply before
        (ask + reply + ask + reply[:-1], 4, mask[0] + m, mask[1] + m),  # cut short
    ):
        with pytest.raises(ValueError):
            read(first, wrong)


def test_examples_hold_their_whole_context(spark, monkeypatch):
    """A row for each reply, with all turns before it; results hang on these rows; long conversations are handed on in parts."""
    rows = [(1, t, ("user", "assistant")[t % 2], f"turn {t} " * 40) for t in range(301)] + [(2, 0, "user", "alone")]
    df = spark.createDataFrame(rows, "conv_id long, turn long, role string, text string")
    got = sorted(chat.examples(df).collect(), key=lambda r: (r.conv_id, r.example))
    assert [r.n_turns for r in got] == [*range(2, 301, 2), 301, 1] and got[-2].loss_start is None and got[-1].loss_start is None
    for r in got[:150]:
        assert r.text[r.loss_start : r.loss_end] == rows[r.n_turns - 1][3] and r.text.count(chat.OPEN) == r.n_turns and got[150].text.startswith(r.text)
    assert sum(len(r.text) for r in got) == sum(r.formatted_chars for r in chat.digests(df).collect())
    rendered = [chat.render(df).orderBy("conv_id", "pos").toArrow().to_batches()[0]]
    monkeypatch.setattr(chat, "_READY_CHARS", 1 << 16)
    parts = list(chat._expand(iter(rendered)))
    assert len(parts) > 20 and max(p.nbytes for p in parts) < 1 << 19
    lost = [p.set_column(3, "text", pa.array([x[5:] for x in p.column("text").to_pylist()])) for p in parts]
    with pytest.raises(ValueError):
        list(chat._read_back(iter(lost)))


@pytest.fixture(scope="module")
def codec():
    return sentencepiece_codec.Codec(sentencepiece_codec.read_model(PIECES))


@pytest.fixture(scope="module")
def library():
    import sentencepiece

    return sentencepiece.SentencePieceProcessor(model_file=PIECES)


@settings(max_examples=300, deadline=None)
@given(st.lists(st.sampled_from(["a", "the", " ", "  ", "\n", "ing", "é", "日本", "1", "<s>", "<0x41>", "▁", "\t", "𠀀", "\x00", "er", "tion", "."]), max_size=14).map("".join))
@example("\n\x00")
def test_ids_equal_the_library(codec, library, text):
    ids = codec.encode(text)
    assert ids == library.encode(text) and codec.decode(ids) == library.decode(ids)


def test_unigram_paths_equal_the_library(codec):
    """The same pieces as a unigram model, with scores that fall with the rank."""
    import sentencepiece
    from sentencepiece import sentencepiece_model_pb2 as pb

    proto = pb.ModelProto()
    proto.ParseFromString(sentencepiece_codec.read_model(PIECES))
    proto.trainer_spec.model_type = pb.TrainerSpec.UNIGRAM
    for k, p in enumerate(proto.pieces):
        if p.type == 1:
            p.score = -float(np.log(k + 1)) - 0.001 * (k % 97)
    model = proto.SerializeToString()
    mine, theirs = sentencepiece_codec.Codec(model), sentencepiece.SentencePieceProcessor(model_proto=model)
    rng = random.Random(2)
    for _ in range(300):
        text = "".join(rng.choice("aeinrstlo ,.é日") for _ in range(rng.randrange(30)))
        a, b = mine.encode(text), theirs.encode(text)
        score = lambda ids: sum(proto.pieces[i].score for i in ids)
        assert a == b or abs(score(a) - score(b)) < 1e-3 and mine.decode(a) == mine.decode(b)


def test_codec_documents(spark, real, odd, empty, library):
    got = sentencepiece_codec.encode_documents(real, PIECES).collect()
    text = {r.doc_id: r.text for r in real.collect()}
    assert all(r.round_trip and list(r.ids) == library.encode(text[r.doc_id]) and r.n_tokens == len(r.ids) for r in got)
    back = sentencepiece_codec.decode_documents(sentencepiece_codec.encode_documents(real, PIECES), PIECES)
    assert {r.doc_id: r.text for r in back.collect()} == text
    rows = sentencepiece_codec.encode_documents(odd.drop("ids"), PIECES, keep=("doc_id", "source")).collect()
    assert len(rows) == len(ODD) and all(r.round_trip for r in rows)
    assert sentencepiece_codec.encode_documents(empty, PIECES).count() == 0
    clash = sentencepiece_codec.encode_documents(odd, PIECES, keep=("doc_id", "ids", "n_chars"))
    assert clash.columns == ["doc_id", "n_chars", "n_tokens", "ids", "round_trip"] and clash.count() == len(ODD)


# --- quality rules -------------------------------------------------------------------------


def test_rules_remove_common_lines(spark):
    common = "This Line  is everywhere"
    rows = [(i, f"{common}\n" + " ".join(f"w{i}x{k}" for k in range(60)), "h") for i in range(60)]
    rows += [(100 + i, "\n".join([common] * 12) + f"\nonly {i}", "h") for i in range(5)]
    rows += [(200 + i, common.lower() + "\n" + " ".join(f"v{i}x{k}" for k in range(60)), "other") for i in range(5)]
    df = docs(spark, rows, extra=True)
    got = {r.doc_id: r for r in quality_rules.verdicts(df).collect()}
    assert all(got[i].kept and got[i].n_removed_words == 4 for i in range(60))
    assert not any(got[i].kept for i in range(100, 105)) and all(got[i].kept and got[i].n_removed_words == 0 for i in range(200, 205))
    kept = {r.doc_id: r for r in quality_rules.filter_documents(df).collect()}
    assert set(kept) == {*range(60), *range(200, 205)}
    assert kept[3].text == rows[3][1].split("\n")[1] and kept[3].n_chars == len(kept[3].text) and kept[200].text == rows[65][1]
    assert quality_rules.filter_documents(df).columns == df.columns


def test_filtered_documents_keep_columns_of_any_name(spark):
    df = docs(spark, [(i, "The same line of words for each of them\n" + " ".join(f"w{i}x{k}" for k in range(60)), "a") for i in range(30)])
    for c in ("__host", "__k1", "__k2", "__out", "__drop", "__doc", "__text"):
        df = df.withColumn(c, F.lit(f"own {c}"))
    rows = quality_rules.filter_documents(df).collect()
    assert len(rows) == 30 and all(r["__host"] == "own __host" and r["__drop"] == "own __drop" and r["__text"] == "own __text" and not r.text.startswith("The same") and r.n_chars == len(r.text) for r in rows)


def test_a_hot_source_has_the_limit_of_a_small_one(spark):
    """One line in 50 documents goes from a source of 60 and from one of 1,200 alike; one in 20 stays in both."""
    rows = []
    for start, host, n in ((0, "small", 60), (10_000, "hot", 1200)):
        for i in range(n):
            head = ["Often seen line"] * (i < 50) + ["Seldom seen line"] * (i < 20)
            rows.append((start + i, "\n".join([*head, " ".join(f"{host}{i}x{k}" for k in range(60))]), host))
    got = {r.doc_id: r.n_removed_words for r in quality_rules.verdicts(docs(spark, rows)).collect()}
    assert [got[i] for i in range(60)] == [3] * 50 + [0] * 10
    assert [got[10_000 + i] for i in range(1200)] == [3] * 50 + [0] * 1150


def test_rule_statistics_equal_brute_force(spark, odd, empty):
    texts = ["a b c a b c d", "x\nx\n \nx", "# * $%&|<> é", "one two three one two three one two three", " ".join(["r"] * 80), " ".join(f"k{i}" for i in range(70))]
    got = {r.doc_id: r for r in quality_rules.verdicts(docs(spark, [(i, t, "s") for i, t in enumerate(texts)])).collect()}
    for i, t in enumerate(texts):
        w = WORD.findall(t)
        win = Counter(zip(w, w[1:], w[2:]))
        covered = {p for k in range(len(w) - 2) if win[tuple(w[k : k + 3])] > 1 for p in range(k, k + 3)}
        lines = [x for x in t.split("\n") if WORD.search(x)]
        want = (len(w), sum(map(len, w)), sum(c in "#*$%&|<>" for c in t), len(lines) - len(set(lines)), len(covered), len(w) < 50 or 100 * len(covered) > 50 * len(w))
        r = got[i]
        assert (r.n_words, r.word_chars, r.n_symbols, r.n_dup_lines, r.n_repeat_words, r.base_failed) == want
    assert quality_rules.verdicts(odd).count() == len(ODD) and quality_rules.verdicts(empty).count() == 0
    assert quality_rules.filter_documents(odd).count() == 0 and quality_rules.filter_documents(empty).count() == 0


# --- personal data -------------------------------------------------------------------------

_EMAIL = re.compile(r"[A-Za-z0-9._%+-]+@[A-Za-z0-9-]+(\.[A-Za-z0-9-]+)+")
_IP = re.compile(r"[0-9]+(\.[0-9]+)(\.[0-9]+)(\.[0-9]+)")
_CARD = re.compile(r"[0-9]([ -]?[0-9])+")
_PHONE = re.compile(r"\+[0-9][ ().0-9-]+[0-9]")


def brute_spans(t):
    out = [("email", *m.span()) for m in _EMAIL.finditer(t)]
    out += [("ip", *m.span()) for m in _IP.finditer(t) if all(int(x) <= 255 for x in m.group().split("."))]
    for m in _CARD.finditer(t):
        d = re.sub("[^0-9]", "", m.group())
        if 14 <= len(d) <= 19 and sum(sum(divmod(int(c) * (1 + k % 2), 10)) for k, c in enumerate(reversed(d))) % 10 == 0:
            out.append(("card", *m.span()))
    out += [("phone", *m.span()) for m in _PHONE.finditer(t) if 10 <= len(re.sub("[^0-9]", "", m.group())) <= 15]
    return sorted(out, key=lambda x: (x[1], pii.KINDS.index(x[0]), x[2]))


@settings(max_examples=400, deadline=None)
@given(st.lists(st.sampled_from(["a", "b.c", "@", ".", "x-y", "1", "12", "255", "256", " ", "-", "+", "(", ")", "4111111111111111", "é", "\n", "10.0.0.1", "a@b.co", "+1 743 555 3824"]), max_size=16).map("".join))
def test_plain_spans_equal_patterns(text):
    assert pii.spans_of(text)[0] == brute_spans(text)
    assert set(pii.spans_of(text)[0]) <= set(pii.spans_of(text)[1])


@pytest.mark.parametrize(("text", "hit"), [
    ("mail john dot doe at example dot com today", "john dot doe at example dot com"), ("john [at] example [dot] com!", "john [at] example [dot] com"), ("x (at) foo.org", "x (at) foo.org"),
    ("call plus four four seven nine one two three four five six seven", "plus four four seven nine one two three four five six seven"), ("jоhn@example.com", "jоhn@example.com"),
    ("host １０.0.0.１ up", "１０.0.0.１"), ("ip 10 dot 0 dot 0 dot 1", "10 dot 0 dot 0 dot 1"), ("j​ohn@exa​mple.com", "j​ohn@exa​mple.com"),
])
def test_disguises_map_back(text, hit):
    spans = [text[s:e] for _, s, e in pii.spans_of(text)[1]]
    assert hit in spans
    assert hit not in pii.redact_text(text)


@pytest.mark.parametrize("text", [
    "plus 4 four 7 nine 1 two 3 four 5 six 7", "plus one oh one one oh one oh one one one oh", "bob [ @ ] mail.com", "bob ( at) mail.com", "bob {@} mail.com",
    "bob@mail (punkt) com", "bob@mail [punto] com", "bob@mail [ Point ] com",
])
def test_no_other_word_is_needed_for_a_disguise(text):
    """Alone, and beside words that have nothing to do with it."""
    for before in ("", "an anecdote of 2 – 3 lines: "):
        assert text in [(before + text)[s:e] for _, s, e in pii.spans_of(before + text)[1]]


def test_clean_texts_stay(real):
    for t in ("look at the house and dot the i", "we met at noon", "one two three go", "a dot com boom"):
        assert pii.spans_of(t) == ([], []) and pii.redact_text(t) == t


def test_long_runs_are_linear():
    import time

    began = time.time()
    for t in ("1" * 200_000, "a" * 200_000 + "@", "@" * 100_000, "+1" * 100_000, "1.1." * 50_000, "a@" * 100_000, "dot " * 50_000, "one " * 50_000):
        pii.spans_of(t)
    assert time.time() - began < 60


def test_many_finds_are_put_together_in_linear_time():
    import time

    text = "dot mail me at bob at example dot com " + " ".join(f"user{i}@mail{i}.example.com" for i in range(40_000)) + " u [at] example dot org"
    began = time.time()
    base, every = pii.spans_of(text)
    assert len(base) == 40_000 and len(every) >= 40_001 and time.time() - began < 10
    pairs = [("email", 0, 5), ("email", 7, 9), ("ip", 0, 9)]
    more = {("email", 0, 5), ("email", 1, 4), ("email", 4, 8), ("email", 7, 10), ("ip", 2, 3), ("card", 0, 1)}
    assert sorted(pii._outside(pairs, more)) == sorted(x for x in more if not any(b[0] == x[0] and b[1] <= x[1] and x[2] <= b[2] for b in pairs))


def test_long_runs_of_spaces_are_linear():
    import time

    began = time.time()
    for t in (" " * 200_000, "[" + " " * 200_000, "1 " + "-" * 200_000, "one two" + " " * 200_000 + "x", "a" + " " * 200_000 + "at" + " " * 200_000, "( " * 100_000, "1 1a " * 40_000):
        pii.spans_of(t)
    assert time.time() - began < 20


def test_pii_documents(odd, empty, real):
    rows = pii.digests(odd).collect()
    assert len(rows) == len(ODD) and pii.digests(empty).count() == 0
    text = {r.doc_id: r.text for r in real.collect()}
    for r in pii.digests(real).collect():
        base = brute_spans(text[r.doc_id])
        assert r.base_sha256 == hashlib.sha256(",".join(f"{k}:{s}:{e}" for k, s, e in base).encode()).hexdigest()
        assert (r.n_email, r.n_ip, r.n_card, r.n_phone) == tuple(sum(x[0] == k for x in base) for k in pii.KINDS)
    out = pii.redact(real)
    assert out.columns == real.columns
    for r in out.collect():
        assert r.text == pii.redact_text(text[r.doc_id]) and r.n_chars == len(r.text) and not brute_spans(r.text)
    assert pii.redact(odd).count() == len(ODD)


# --- pipeline ------------------------------------------------------------------------------


def test_pipeline_stages(spark):
    import corpus_pipeline

    sf = "/root/testdata/sf0.001"
    seen = spark.read.parquet(f"{sf}/documents.parquet")
    columns = seen.columns
    for name, stage in corpus_pipeline.STAGES[:-1]:
        out = stage(spark, seen, sf)
        assert out.columns == columns, name
        if name == "n-gram jaccard join":
            comps = brute_components([(r.doc_id, r.text) for r in seen.collect()], 5, 80)
            assert sorted(r.doc_id for r in out.collect()) == sorted({c for _, c in comps.values()})
        if name == "quality rules":
            kept = {r.doc_id for r in quality_rules.verdicts(seen).where("kept").collect()}
            assert {r.doc_id for r in out.collect()} == kept
        seen = spark.createDataFrame(out.toPandas(), out.schema)
    ran = corpus_pipeline.run(spark, sf).toPandas()
    assert len(ran) == seen.count() and ran["round_trip"].all()
    none = spark.createDataFrame([], seen.schema)
    for _, stage in corpus_pipeline.STAGES:
        assert stage(spark, none, sf).count() == 0


def test_oracles_agree(spark):
    import duckdb

    from driftledger.llm import queries

    con = duckdb.connect()
    sf = "/root/testdata/sf0.001"
    for t in ("documents", "embeddings", "conversations"):
        con.execute(f"CREATE VIEW {t} AS SELECT * FROM read_parquet('{sf}/{t}.parquet')")
    for name, sql in queries.ORACLES.items():
        got = queries.QUERIES[name](spark, sf)
        want = con.execute(sql).fetchall()
        names = [d[0] for d in con.description]
        assert sorted(got.columns) == sorted(names), name
        assert sorted(map(tuple, got.select(*names).collect()), key=str) == sorted(want, key=str), name
