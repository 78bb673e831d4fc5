import hashlib
import json
import math
import re
import zlib
import time
from collections import defaultdict
from html.parser import HTMLParser

import numpy as np
import pytest
import xxhash
from hypothesis import given, settings
from hypothesis import strategies as st
from pyspark.sql import functions as F

import corpus_pipeline
from wayrank.llm import ann, fingerprints, htmltext, langid, mixing, packing, queries, sharding, shingles, simhash, toxicity, url_filter
from wayrank.llm.common import held_out
from wayrank.llm.components import components

DOCS = "doc_id long, text string, lang string, source string, n_chars int"
PAGES = "page_id long, url string, html string"
VECTORS = "vec_id long, embedding array<float>"
LABELS = "doc_id long, quality int, toxic int"
LONG = "verbum " * 30_000
#: Columns whose names operators use inside.
CLASH = ("size", "shard", "slot", "bucket", "taken", "fp", "rank", "score", "uid", "salt", "length", "digest", "word", "value", "key", "count", "level", "target", "part", "extra", "y", "row", "id", "mark", "words", "cut", "keep_id", "key_id", "copies", "turn", "sharing", "stays", "_mix_id", "_mix_words", "_mix_cut", "bands", "root", "host", "slots", "blocks", "language", "dim", "block", "v")

MESSY = [
    (1, "the quick brown fox jumps over the lazy dog", "en", "a", 43), (2, "the quick brown fox jumps over the lazy dog", "en", "a", 43), (2, "the quick brown fox jumps over the lazy dog", "en", "a", 43),
    (3, None, "en", "a", None), (4, "", None, None, 0), (5, LONG, "la", "b", len(LONG)), (6, " \t\n\x0b", None, "", 4), (7, "<|endoftext|> 12 \U0001f600 é", "fr", None, 20), (None, "ein hund", "de", "b", 8),
]


def messy(df):
    return df.withColumns({c: F.lit("x") for c in CLASH})


@pytest.fixture(scope="module")
def docs(spark):
    return messy(spark.createDataFrame(MESSY, DOCS))


@pytest.fixture(scope="module")
def real(spark):
    return spark.read.parquet("/root/testdata/sf0.01/documents.parquet").repartition(4)


def rows(df):
    return [r.asDict() for r in df.collect()]


LABELLED = [(1, 1, 0), (5, 0, 1), (5, None, None), (None, 0, 1)]
DOC_OPERATORS = {
    "fingerprints": lambda d: fingerprints.fingerprint_documents(d),
    "language": lambda d: langid.identify(d),
    "shards": lambda d: sharding.shard_documents(d, sharding.HashTree.of(8)),
    "toxicity": lambda d: toxicity.score(d, d.sparkSession.createDataFrame(LABELLED, LABELS)),
    "packing": lambda d: packing.pack(d),
    "near": lambda d: simhash.near_groups(d),
    "mix": lambda d: mixing.mix(d),
    "apply_mix": lambda d: mixing.apply_mix(d),
}


@pytest.mark.parametrize("name", DOC_OPERATORS)
def test_empty_tables(spark, name):
    assert DOC_OPERATORS[name](spark.createDataFrame([], DOCS)).count() == 0


@pytest.mark.parametrize("name", [n for n in DOC_OPERATORS if n not in ("packing", "apply_mix")])
def test_messy_tables_keep_every_row(docs, name):
    got = DOC_OPERATORS[name](docs)
    assert sorted(str(r["doc_id"]) for r in got.collect()) == sorted(str(r[0]) for r in MESSY)


# 1 Fingerprints


def brute(rows_):
    order = sorted(rows_, key=lambda r: (r[0] is not None, r[0]), reverse=True)
    out = []
    for k, (i, t) in enumerate(order):
        n = order[(k + 1) % len(order)][1]
        half = len(t) // 2
        e = t[: len(t) - half] + n[:half]
        out.append((i, len(t), hashlib.sha256(e.encode()).hexdigest(), e))
    return out


@pytest.mark.parametrize("parts", [1, 3, 7])
def test_edited_texts(spark, parts):
    data = [(i * i, "".join(chr(97 + (i * j) % 29) for j in range(i % 13 * 3)) + "é😀" * (i % 3)) for i in range(40)] + [(None, "last one")]
    got = {r["doc_id"]: r for r in rows(fingerprints.fingerprint_documents(spark.createDataFrame(data, "doc_id long, text string"), parts=parts))}
    for i, n, sha, edited in brute(data):
        assert (got[i]["n_chars"], got[i]["edited_sha256"]) == (n, sha)
        assert got[i]["edited_fingerprint"] == str(fingerprints.fingerprint(fingerprints.codes_of(edited)))
        assert 0 <= got[i]["near_edited"] <= 1 and 0 <= got[i]["near_next"] <= 1


def test_rows_without_ids_are_all_there(spark):
    """A table without ids, and one id for all: each text once, whatever ranges they lie in."""
    for key in (None, 4):
        df = spark.createDataFrame([(key, f"text {i} " * (i % 5 + 1)) for i in range(40)], "doc_id long, text string")
        got = fingerprints.fingerprint_documents(df, parts=5).collect()
        assert sorted(r["fingerprint"] for r in got) == sorted(str(fingerprints.fingerprint(fingerprints.codes_of(r["text"]))) for r in df.collect())


def test_repeated_rows_and_single_document(spark):
    got = rows(fingerprints.fingerprint_documents(spark.createDataFrame([(5, "abcd")] * 3, "doc_id long, text string")))
    assert len(got) == 3 and all(r["edited_sha256"] == hashlib.sha256(b"abab").hexdigest() for r in got) and all(r["near_next"] == 1 for r in got)


@settings(max_examples=150, deadline=None)
@given(st.text(max_size=60), st.text(max_size=60), st.data())
def test_spans_and_extensions(a, b, data):
    b = a[: len(a) // 2] + b
    p, q = fingerprints.Prefixes(fingerprints.codes_of(a)), fingerprints.Prefixes(fingerprints.codes_of(b))
    i, j = data.draw(st.integers(0, len(a))), data.draw(st.integers(0, len(b)))
    want = 0
    while i + want < len(a) and j + want < len(b) and a[i + want] == b[j + want]:
        want += 1
    assert fingerprints.common_extension(p, i, q, j) == want
    n = data.draw(st.integers(0, min(len(a) - i, len(b) - j)))
    assert fingerprints.same_span(p, i, q, j, n) == (a[i : i + n] == b[j : j + n])


def test_likeness():
    rng = np.random.default_rng(1)
    words = [" ".join("".join(chr(97 + c) for c in rng.integers(0, 26, 6)) for _ in range(300)) for _ in range(2)]
    fp = lambda t: fingerprints.fingerprint(fingerprints.codes_of(t))
    a, b = fp(words[0]), fp(words[1])
    assert fingerprints.likeness(a, a) == 1 and fingerprints.likeness(a, b) < 0.05
    half = words[0][:1000] + words[1][1000:]
    assert 0.35 < fingerprints.likeness(a, fp(half)) < 0.6
    edited = words[0].replace(words[0][700:706], "zzzzzz")
    assert fingerprints.likeness(a, fp(edited)) > 0.85
    shifted = "a new beginning " + words[0]
    assert fingerprints.likeness(a, fp(shifted)) > 0.9
    assert fingerprints.likeness(fingerprints.Fingerprint.parse(str(a)), fp(half)) == fingerprints.likeness(a, fp(half))
    assert fingerprints.likeness(fp(""), fp("")) == 1 and fingerprints.likeness(fp(""), a) == 0


# 2 Language


def test_languages_of_real_texts(real):
    got = langid.identify(real).join(real.select("doc_id", "lang"), "doc_id").toPandas()
    held = got[got["held_out"]]
    assert (held["lang_pred"] == held["lang"]).mean() > 0.97 and got["rejected"].mean() < 0.01
    assert set(got[got["held_out"]]["doc_id"]) == {i for i in got["doc_id"] if zlib.crc32(str(i).encode()) % 5 == 0}


def test_unknown_languages_are_rejected(real):
    model = langid.fit(real)
    for t in (None, "", "12 345 !!!"):
        assert model.predict(t) == ("und", 0.0, True)
    assert model.predict("Съешь же ещё этих мягких французских булок, да выпей чаю. " * 20)[2]
    assert model.predict("ㅎㄱ 한국어 문서는 여기에 없습니다 " * 20)[2]
    assert not any(model.predict(r["text"])[2] for r in real.limit(50).collect())


def test_prediction_uses_the_text_alone(real):
    a = langid.identify(real).select("doc_id", "lang_pred", "score")
    other = real.withColumn("lang", F.when(langid.held_out(F.col("doc_id")), F.lit("xx")).otherwise(F.col("lang"))).withColumn("source", F.lit("s"))
    assert sorted(map(str, a.collect())) == sorted(map(str, langid.identify(other).select("doc_id", "lang_pred", "score").collect()))


# 3 Sharding


def test_growth_moves_rows_only_into_the_new_shard(real):
    got = sharding.shard_documents(real, sharding.HashTree.of(8)).toPandas()
    moved = got[got["shard"] != got["grown_shard"]]
    assert set(moved["grown_shard"]) == {8} and 0.05 < len(moved) / len(got) < 0.2
    for _, g in got.groupby("shard"):
        assert sorted(g["slot"]) == list(range(len(g)))
    texts = {r["doc_id"]: r["text"].encode() for r in real.collect()}
    assert all(zlib.crc32(texts[i]) == c and len(texts[i]) + 1 == s for i, c, s in zip(got["doc_id"], got["text_crc32"], got["size"], strict=True))
    grown = sharding.HashTree.of(8).grown().leaves
    assert grown == sharding.HashTree.of(9).leaves


def test_weights_decide_and_confine_movement(spark):
    L = sharding.Leaf
    old = sharding.HashTree((L(0, 0, 0, 1), L(0, 0, 1, 3), L(0, 1, 2, 2), L(1, 0, 3, 2), L(1, 1, 4, 0)))
    new = sharding.HashTree((L(0, 0, 0, 1), L(0, 0, 1, 1), L(0, 1, 2, 2), L(1, 0, 3, 2), L(1, 1, 4, 0)))
    got = spark.range(20_000).select(old.place(F.col("id")).alias("a"), new.place(F.col("id")).alias("b")).toPandas()
    share = got["a"].value_counts(normalize=True).sort_index()
    assert np.allclose(share.to_numpy(), np.array([1, 3, 2, 2]) / 8, atol=0.02) and 4 not in share.index
    moved = got[got["a"] != got["b"]]
    # Out of the region, the rack and the shard whose weights fell, and nowhere else.
    assert set(zip(moved["a"], moved["b"], strict=True)) <= {(0, 3), (1, 3), (2, 3), (0, 2), (1, 2), (1, 0)}


# 4 Neighbours


def brute_nearest(data, k, every=20):
    good = {i: np.array(v, float) for i, v in data if i is not None and v and all(x is not None and math.isfinite(x) for x in v) and any(v)}
    out = {}
    for q, v in good.items():
        if q % every == 0:
            rest = [(-float(v @ w), i) for i, w in good.items() if i != q and len(w) == len(v)]
            out[q] = [i for _, i in sorted(rest)[:k]]
    return out


def test_neighbours_with_odd_vectors(spark):
    rng = np.random.default_rng(2)
    data = [(i, [float(np.float32(x)) for x in rng.normal(size=6)]) for i in range(300)] + [(400 + i, [0.5] * 6) for i in range(60)]
    data += [(1000, None), (1020, [0.0] * 6), (1040, [None, 1.0]), (1060, [float("nan")] * 6), (1080, [1.0, 2.0]), (1081, [2.0, 1.0]), (None, [1.0] * 6), (1100, [])]
    got = ann.nearest(spark.createDataFrame(data, VECTORS), rows=120).toPandas().sort_values(["query_id", "rank"])
    want = brute_nearest(data, 20)
    assert set(got["query_id"]) == set(want)
    hit = sum(len(set(g["vec_id"]) & set(want[q])) for q, g in got.groupby("query_id")) / sum(map(len, want.values()))
    assert hit > 0.98
    assert got[got["query_id"] == 400]["vec_id"].tolist() == want[400]  # copies: ties to the smaller ids
    assert got[got["query_id"] == 1080]["vec_id"].tolist() == [1081]
    assert all(g["rank"].tolist() == list(range(1, len(g) + 1)) for _, g in got.groupby("query_id"))
    v = {i: np.array(x, float) for i, x in data if x}
    assert all(math.isclose(s, float(v[a] @ v[b]), rel_tol=1e-12) for a, b, s in zip(got["query_id"], got["vec_id"], got["score"], strict=True))


def test_neighbours_of_real_vectors(spark):
    e = spark.read.parquet("/root/testdata/sf0.01/embeddings.parquet")
    data = [(r["vec_id"], list(r["embedding"])) for r in e.collect()]
    want = brute_nearest(data, 20)
    got = ann.nearest(e, rows=200).toPandas()
    assert sum(len(set(g["vec_id"]) & set(want[q])) for q, g in got.groupby("query_id")) / (20 * len(want)) >= 0.95
    assert ann.nearest(spark.createDataFrame([], VECTORS)).count() == 0


def test_graph_round_trip():
    rng = np.random.default_rng(1)
    g = ann.build(np.arange(500), rng.normal(size=(500, 8)))
    row = {"ids": g.ids.astype("<i8").tobytes(), "starts": g.starts.astype("<i8").tobytes(), "vectors": g.vectors.astype("<f8").tobytes(), "widths": np.array([x.shape[1] for x in g.layers], "<i4").tobytes(), "counts": np.array([len(x) for x in g.members], "<i4").tobytes(), "members": np.concatenate(g.members).astype("<i4").tobytes(), "neighbours": np.concatenate([x.ravel() for x in g.layers]).astype("<i4").tobytes(), "entry": g.entry}
    q = rng.normal(size=(9, 8))
    for a, b in zip(ann.search(g, q, 5), ann.search(ann.load(row), q, 5), strict=True):
        assert (a == b).all()
    assert all(((x >= -1) & (x < 500)).all() for x in g.layers) and (g.layers[0] != np.arange(500)[:, None]).all()


# 5 Pages

PAGE = (
    '<!DOCTYPE html><html><head><title>T</title><style>p{{}}</style><script>var t="</p>";</script></head><body><header>Site</header><nav><ul><li><a href="/">Home</a></li></ul></nav>'
    '<div class="cookie-notice">We use cookies</div><div class="ad">Buy</div><article><h1>Title {n}</h1><p>One &amp; <b>two</b>.<br>Three\n  four</p><p>Share this story now</p><p>Body {n} <!-- x --> a&nbsp;b</p>'
    '<div class="comments"><p>First!</p></div><form><input value="a"><p>Sign up</p></form></article><aside>Links</aside><footer>&copy; us</footer></body></html>'
)


def test_main_text_of_a_page():
    got = htmltext.extract(PAGE.format(n=1))
    assert got == "Title 1 One & two. Three four Share this story now Body 1 a b"


@pytest.mark.parametrize(
    ("page", "text"),
    [
        (None, ""), ("", ""), ("plain words", "plain words"), ("<p>a<p>b", "a b"), ("<article><p><b>x<br><p>y", "x y"), ("<p>a &lt;b&gt; &#233; &unknown;</p>", "a <b> é &unknown;"),
        ("<div><span>a</span>b<i>c</i></div>", "abc"), ("<p>a < b</p>", "a < b"), ("<p hidden>no</p><p>yes</p>", "yes"), ("<script>x<p>y</script>z", "z"), ("<p>" + "w " * 50_000 + "</p>", ("w " * 50_000).strip()),
    ],
)
def test_odd_pages(page, text):
    assert htmltext.extract(page) == text


ODD = {
    "a": "<a x", "quote": '<a x="', "closed": '<a x=">', "div": "<div>", "ad": '<div class="ad">', "comment": "<!--", "less": "<", "item": "<li><b>", "end": "</div>", "script": "<script>", "article": "<div class=ad><article>", "mixed": "\"'<p b=", "name": "a", "space": "<p a ", "p": "<p><object>",
}


@pytest.mark.parametrize("name", ODD)
def test_long_odd_pages_take_linear_time(name):
    """A megabyte each; a page that nests or repeats is read no slower than others."""
    page = ("<p " if name == "name" else "<p>start</p>") + ODD[name] * (1_000_000 // len(ODD[name])) + "<p>end"
    start = time.process_time()
    htmltext.extract(page)
    assert time.process_time() - start < 8


@pytest.mark.parametrize(
    ("page", "text"),
    [
        ('<body class="overflow-hidden"><p>a</p></body>', "a"), ('<div data-title="The hidden valley"><p>a</p></div>', "a"), ('<div title="display: none"><p>a</p></div>', "a"),
        ('<main class="has-sidebar"><p>a</p></main>', "a"), ('<article class="with-comments comments"><p>a</p><div class="comments">no</div></article>', "a"),
        ('<div class="article-header"><h1>a</h1></div><p>b</p>', "a b"), ('<div id="search-results"><p>a</p></div>', "a"), ('<div class="modal"><main><p>a</p></main></div><div class="ad">no</div>', "a"),
        ('<div class="widget"><article><p>a</p></article></div>', "a"), ('<article><p>a</p></article><div class="related"><article>no</article></div>', "a"),
        ('<main><p>a</p><div class="comment-list"><article class="comment">no</article></div></main>', "a"), ('<div class="widget"><p>a</p></div>', "a"),
        ("<p HIDDEN>no</p><p hidden=''>no</p><p aria-hidden='true'>no</p><p style='color:red; display : none'>no</p><p hidden='until-found'>a</p><p aria-hidden=false>b</p>", "a b"),
        ('<div class="cookieNotice">no</div><div class="ad-slot-3">no</div><div id="sidebar-left">no</div><p>a</p>', "a"),
    ],
)
def test_names_drop_only_what_they_name(page, text):
    assert htmltext.extract(page) == text


def test_templates_take_repeated_blocks_away(spark):
    data = [(i, f"http://a.org/{i}", PAGE.format(n=i)) for i in range(12)] + [(50 + i, f"http://b.org/{i}", PAGE.format(n=i)) for i in range(3)] + [(90, None, None), (91, "http://a.org/x", ""), (12, "http://a.org/1", PAGE.format(n=1))]
    df = spark.createDataFrame([d for d in data if d[0] != 91], PAGES).withColumns({c: F.lit(1) for c in CLASH})
    got = {r["page_id"]: r for r in rows(htmltext.main_text(df))}
    # What an article holds is its own, though all pages of the host repeat it.
    assert got[3]["text"] == "Title 3 One & two. Three four Share this story now Body 3 a b"
    assert got[51]["text"] == "Title 1 One & two. Three four Share this story now Body 1 a b"
    assert got[90]["text"] == "" and all(r["n_chars"] == len(r["text"]) for r in got.values())
    few = htmltext.MOST_SENT
    try:
        htmltext.MOST_SENT = -1  # the way beyond the broadcast
        assert {r["page_id"]: r["text"] for r in rows(htmltext.main_text(df))} == {k: r["text"] for k, r in got.items()}
    finally:
        htmltext.MOST_SENT = few
    assert htmltext.main_text(spark.createDataFrame([], PAGES)).count() == 0


class Outline(HTMLParser):
    """Paths of elements and texts of well-formed pages, in order."""

    def __init__(self, page):
        super().__init__()
        self.path, self.elements, self.blocks = (), [], []
        self.feed(page)

    def handle_starttag(self, tag, attrs):
        self.path = (*self.path, (tag, dict(attrs).get("class", "")))
        self.elements.append(self.path)

    def handle_endtag(self, tag):
        self.path = self.path[:-1]

    def handle_data(self, data):
        if data.strip():
            self.blocks.append((self.path, " ".join(data.split())))


def brute_texts(pages, share=0.3, least=4, most=0.5):
    """Main texts of one host's pages without article elements, by written-out vectors, classes and slots."""
    outlines = [Outline(p) for p in pages]
    marked = [o for o in outlines if o.elements]
    enough = max(least, share * len(marked))
    vectors = defaultdict(lambda: [0] * len(marked))
    places = defaultdict(list)
    for k, o in enumerate(marked):
        for e in o.elements:
            vectors["element", e][k] += 1
        for place, b in enumerate(o.blocks):
            vectors["block", b][k] += 1
            if vectors["block", b][k] == 1:
                places[b].append(place)
    held = {t: v for t, v in vectors.items() if sum(n > 0 for n in v) >= enough}
    classes = defaultdict(list)
    for (kind, t), v in held.items():
        if kind == "block":
            classes[tuple(v)].append(t)
    order = {v: sorted(members, key=lambda t: sum(places[t]) / len(places[t])) for v, members in classes.items()}
    template = {t for members in classes.values() for t in members}
    data = lambda o, e: sum(len(text.split()) for path, text in o.blocks if (path, text) not in template and path[: len(e)] == e)
    whole = sum(data(o, ()) for o in marked) / max(1, len(marked))
    slots = []
    for (kind, e), v in held.items():
        if kind == "element" and max(v) == 1 and e[-1][0] in htmltext.HOLDERS:
            mean = sum(data(o, e) for o, n in zip(marked, v, strict=True) if n) / sum(v)
            if mean > 0 and mean >= most * whole:
                slots.append(e)
    out = []
    for o in outlines:
        valid = set()
        for members in order.values():
            seen = [t for t in o.blocks if t in members]
            if seen and seen == members * (len(seen) // len(members)):
                valid |= set(members)
        inner = lambda path: max((len(s) for s in slots if path[: len(s)] == s), default=0)
        best = max((inner(path) for path, _ in o.blocks), default=0)
        if best > 2:  # below the body
            got = [text for path, text in o.blocks if inner(path) == best or (path and path[-1][0] == "h1" and (path, text) not in valid)]
        else:
            got = [text for path, text in o.blocks if (path, text) not in valid]
        out.append(" ".join(got or [text for _, text in o.blocks]))
    return out


def flat_page(rng, n, layout):
    """A page without an article element: lines that repeat on all pages, on some, in the text, or nowhere."""
    text = "".join(f"<p>{' '.join(rng.choice(['alfa', 'bravo', 'carla', 'dora', 'emil'], rng.integers(4, 30)))} {n}.{i}</p>" for i in range(rng.integers(1, 5)))
    own = f"<h1>Title {n}</h1><p>The same opening sentence.</p>{text}"
    promo = "<div><p>Buy our new thing</p><p>Only today</p></div>" if rng.random() < 0.75 else ""
    swapped = "<div><p>Only today</p><p>Buy our new thing</p></div>" if rng.random() < 0.1 else promo
    side = f"<div class='x9'><p>Seen {n}</p></div>"
    if layout == "body":
        return f"<html><body><p>Site line</p>{text}<p>All rights</p></body></html>"
    if layout == "two":
        return f"<html><body><section class='left'><p>Other layout</p></section><section class='txt'>{own}</section>{swapped}</body></html>"
    return f"<html><body><div class='top'><p>Site line</p></div>{swapped}<div class='txt'>{own}</div>{side}<div class='end'><p>All rights</p></div></body></html>"


@pytest.mark.parametrize("layouts", [("one",), ("body",), ("one", "two"), ("one", "one", "two", "body")])
def test_templates_equal_a_written_out_deduction(spark, layouts):
    rng = np.random.default_rng(len(layouts))
    pages = [flat_page(rng, n, layouts[n % len(layouts)]) for n in range(41)]
    pages += ["<p>broken", "", "plain words", "<div><p>odd one</p></div>"]
    pages[-4] = "<p>broken</p>"
    want = brute_texts(pages)
    df = spark.createDataFrame([(i, f"http://a.org/{i}", p) for i, p in enumerate(pages)], PAGES).repartition(3)
    got = {r["page_id"]: r["text"] for r in htmltext.main_text(df).collect()}
    assert [got[i] for i in range(len(pages))] == want
    joined = " ".join(want)
    if layouts == ("one",):
        assert "Site line" not in joined and "All rights" not in joined and "Seen" not in joined and joined.count("same opening") == 41
        assert all(f"Title {n} The same" in want[n] for n in range(41))


def test_pages_without_markup_leave_the_template(spark):
    rng = np.random.default_rng(9)
    pages = [flat_page(rng, i, "body") for i in range(12)]
    data = [(i, f"http://a.org/{i}", p) for i, p in enumerate(pages)] + [(20, "http://a.org/20", None), (21, "http://a.org/21", ""), (22, "http://a.org/22", "plain words"), (23, "http://a.org/23", "<!-- x -->")]
    got = {r["page_id"]: r["text"] for r in rows(htmltext.main_text(spark.createDataFrame(data, PAGES)))}
    assert all("Site line" not in got[i] and "All rights" not in got[i] and f"{i}.0" in got[i] for i in range(12))
    assert [got[i] for i in range(20, 24)] == ["", "", "plain words", ""]


def test_real_articles(spark):
    df = spark.read.parquet("/root/testdata/sf0.01/pages.parquet")
    import html as html_

    got = {r["page_id"]: r["text"] for r in htmltext.main_text(df).collect()}
    for r in df.collect():
        body = r["html"].split("<article>")[1].split("</article>")[0]
        want = " ".join(html_.unescape(re.sub(r"</?(p|br|h1)>", " ", body).replace("<b>", "")).split())
        assert got[r["page_id"]] == want


# 6 Toxicity


def test_toxicity_on_held_out_texts(spark, real):
    labels = spark.read.parquet("/root/testdata/sf0.01/labels.parquet")
    got = toxicity.score(real, labels).join(labels, "doc_id").toPandas()
    assert got["score"].between(0, 1).all() and ((got["score"] >= 0.5) == (got["predicted"] == 1)).all()
    held = got[got["held_out"]]
    assert (held["predicted"] == held["toxic"]).mean() > 0.9
    assert ((held["toxic"] == 0) & (held["predicted"] == 1)).sum() == 0


def test_label_model_finds_accuracies():
    rng = np.random.default_rng(0)
    y = rng.random(4000) < 0.3
    rates = [(0.6, 0.02), (0.5, 0.01), (0.4, 0.01), (0.3, 0.3)]
    votes = np.stack([rng.random(4000) < np.where(y, a, b) for a, b in rates], 1).astype(float)
    votes = np.hstack((votes, votes[:, :1]))  # one voter twice
    known = np.where(np.arange(4000) < 300, y, -1).astype(int)
    m = toxicity.fit_label_model(votes, known)
    assert np.allclose(m.fires[1][:4], [a for a, _ in rates], atol=0.08) and m.weight[0] < 0.7 < m.weight[1]
    assert ((m.posterior(votes) > 0.5) == y).mean() > 0.88
    free = toxicity.fit_label_model(votes, known, clamp=False)
    assert np.allclose(free.fires[1][:4], [a for a, _ in rates], atol=0.12) and ((free.posterior(votes) > 0.5) == y).mean() > 0.85


def test_toxicity_without_labels(spark, docs):
    got = toxicity.score(docs, spark.createDataFrame([], LABELS)).toPandas()
    assert (got["score"] == 0).all() and (got["predicted"] == 0).all()


def test_voters_match_whole_words_and_beginnings():
    v = toxicity.Voters(("idiot", "lowei*"))
    assert v.hits("An IDIOT, idiots; Loweiheit xlowei lowei")[:2].tolist() == [1, 2]
    assert v.hits(None)[:2].tolist() == [0, 0]


# 7 URL rules


def brute_rule(url, rules):
    host = path = ""
    if url and "://" in url:
        host, path = re.match(r"([^/?#]*)([^?#]*)", url.split("://", 1)[1], re.S).groups()
        host = host.translate({i: i + 32 for i in range(65, 91)})
    fits = [(len(h + p), len(h), h + p, v) for v, h, p in rules if (host == h or host.endswith("." + h)) and path.startswith(p)]
    best = max(fits, default=None)
    return host, path, best and best[2], best[3] if best else "allow"


def test_url_rules(spark):
    rules = [*queries.RULES, ("block", "a.b.org", "/"), ("allow", "b.org", "/x/y"), ("block", "b.org", "/x"), ("allow", "b.org", "/x/y"), ("block", "", "/"), (None, "q.org", "/"), ("block", "c.com", ""), ("block", "ex.com", "")]
    urls = [None, "", "nothing", "http://", "http://ORG/", "https://Example.ORG/es/1?x#y", "http://example.org", "http://www.example.org/en/12", "http://notexample.org/es/", "ftp://a.b.org/x/y/z", "http://b.org/x/yy", "http://b.org/x", "http://z.a.b.org", "http://c.com", "http://d.c.com?q", "http://com/fr/", "http://x.com/de/é\n", "http://É.com/fr/", "http://org:80/", "://x.org/", "http://a..org/", "http://x.org/\U0010ffff", "http://example.com/a", "http://ex.com", "http://www.ex.com/a", "http://ex.com.org/a", "http://" + "a." * 6000 + "b.org/x"]
    df = spark.createDataFrame([(i % 7, u) for i, u in enumerate(urls + urls[:3])], "page_id long, url string").withColumns({c: F.lit(1) for c in CLASH if c != "path"})
    got = sorted(str((r["page_id"], r["host"], r["path"], r["rule"], r["verdict"])) for r in url_filter.judge(df, url_filter.rule_frame(spark, rules)).collect())
    good = {(h, p): v for v, h, p in sorted((r for r in rules if r[0] and r[1]), key=lambda r: r[0])}
    want = sorted(str((i % 7, *brute_rule(u, [(v, h, p) for (h, p), v in good.items()]))) for i, u in enumerate(urls + urls[:3]))
    assert got == want
    none = url_filter.judge(df, spark.createDataFrame([], "verdict string, host string, path string"))
    assert all(r["rule"] is None and r["verdict"] == "allow" for r in none.collect()) and none.count() == len(urls) + 3
    assert url_filter.judge(spark.createDataFrame([], "page_id long, url string"), url_filter.rule_frame(spark, rules)).count() == 0


# 8 Packing


def test_packing_is_whole_and_tight(real, docs):
    for df in (real, docs):
        got = packing.pack(df).toPandas()
        for _, g in got.sort_values("offset").groupby("sequence_id"):
            assert g["offset"].tolist() == [0, *np.cumsum(g["length"])[:-1]] and g["length"].sum() <= 1024
        ids = defaultdict(list)
        for r in df.collect():
            ids[r["doc_id"]].append(np.array([*packing.encode(r["text"]), 2], "<u4"))
        for key, g in got.groupby("doc_id", dropna=False):
            key = None if key != key else key
            docs_ = ids[key]
            assert g["length"].sum() == sum(map(len, docs_))
            for n, start, crc in zip(g["length"], g["start"], g["ids_crc32"], strict=True):
                assert any(zlib.crc32(d[start : start + n].tobytes()) == crc for d in docs_)
            long_ = g[g["piece"] > 0]
            assert (long_["length"] == 1024).all()
        least = -(-got["length"].sum() // 1024)
        assert got["sequence_id"].nunique() <= least * 1.02 + 3


def test_ids_are_those_of_the_tokenizer_file():
    from wayrank import _tokenizer_assets
    from tokenizers import Tokenizer

    t = Tokenizer.from_file(_tokenizer_assets.path("byte_bpe_50k.json"))

    @settings(max_examples=200, deadline=None)
    @given(st.text(max_size=80))
    def same(text):
        text = text.encode("utf-8", "ignore").decode()
        assert packing.encode(text) == t.encode(text, add_special_tokens=False).ids

    same()
    for text in ("a<|endoftext|>b", "  x \n\n y  ", "don't 1234 ...", "é́ ​﻿"):
        assert packing.encode(text) == t.encode(text, add_special_tokens=False).ids


@settings(max_examples=200, deadline=None)
@given(st.dictionaries(st.integers(1, 30), st.integers(0, 9), max_size=15))
def test_plans_place_everything_once(counts):
    bins, seen = defaultdict(list), defaultdict(set)
    for p in packing.plan(counts, 30):
        for j in range(p.count):
            bins[p.sequence + j].append((p.offset, p.length))
            assert p.rank + j not in seen[p.length]
            seen[p.length].add(p.rank + j)
    assert {n: len(s) for n, s in seen.items()} == {n: c for n, c in counts.items() if c}
    for b in bins.values():
        at = 0
        for offset, n in sorted(b):
            assert offset == at
            at += n
        assert at <= 30
    total = sum(n * c for n, c in counts.items())
    assert len(bins) <= max(2 * -(-total // 30), 1)


# 9 Near-duplicates


def brute_print(text):
    words = re.findall(r"[^\x20\x09-\x0D]+", (text or "").translate({i: i + 32 for i in range(65, 91)}))
    if not words:
        return 0
    h = [xxhash.xxh64_intdigest(" ".join(words[i : i + 4]).encode(), 42) for i in range(max(1, len(words) - 3))]
    return sum(1 << b for b in range(64) if 2 * sum(x >> b & 1 for x in h) > len(h))


@settings(max_examples=80, deadline=None)
@given(st.text(alphabet="aAbZé \t\n\x0b\x1f .", max_size=60))
def test_fingerprints_of_shingles(text):
    assert simhash.fingerprint(text) == brute_print(text)


def brute_groups(fps, bits):
    root = list(range(len(fps)))

    def find(i):
        while root[i] != i:
            i = root[i]
        return i

    for i in range(len(fps)):
        for j in range(i):
            if (fps[i] ^ fps[j]).bit_count() <= bits:
                a, b = find(i), find(j)
                root[max(a, b)] = min(a, b)
    return [find(i) for i in range(len(fps))]


@pytest.mark.parametrize("leaf", [4096, 40])
def test_links_lose_no_pair(spark, leaf):
    rng = np.random.default_rng(leaf)
    base = rng.integers(0, 2**63, 120, dtype=np.uint64) * 2 + 1
    near = [int(b) ^ sum(1 << int(k) for k in rng.choice(64, rng.integers(0, 8), replace=False)) for b in base for _ in range(6)]
    fps = sorted({*map(int, base), *near, 0, 2**64 - 1})
    df = spark.createDataFrame([(int(np.uint64(f).astype(np.int64)),) for f in fps], "fp long")
    got = components(simhash.links(df, bits=4, leaf=leaf, sample=200))
    mask = (1 << 64) - 1
    group = {r["node"] & mask: r["root"] & mask for r in got.collect()}
    by = defaultdict(set)
    for f, g in zip(fps, brute_groups(fps, 4), strict=True):
        by[g].add(f)
    ours = defaultdict(set)
    for f in fps:
        ours[group.get(f, f)].add(f)
    assert sorted(map(sorted, by.values())) == sorted(map(sorted, ours.values()))


def test_near_groups_of_real_texts(real, docs):
    for df in (real, docs):
        got = simhash.near_groups(df).toPandas()
        data = sorted(((r["doc_id"], brute_print(r["text"])) for r in df.select("doc_id", "text").collect()), key=lambda p: (p[0] is None, p[0]))
        want = {i: data[g][0] for (i, _), g in zip(data, brute_groups([f for _, f in data], 4), strict=True)}
        for i, c in zip(got["doc_id"], got["component_id"], strict=True):
            assert (None if c != c else c) == want[None if i != i else i]


def test_components_of_chains_and_stars(spark):
    rng = np.random.default_rng(0)
    edges = [(i, i + 1) for i in range(0, 200)] + [(1000, 1000 + i) for i in range(50)] + [(5, 5), (7000, 6999)]
    order = rng.permutation(len(edges))
    df = spark.createDataFrame([edges[i][:: rng.choice([1, -1])] for i in order], "a long, b long")
    got = {r["node"]: r["root"] for r in components(df).collect()}
    assert all(got[i] == 0 for i in range(201)) and all(got[1000 + i] == 1000 for i in range(50)) and got[7000] == got[6999] == 6999
    assert components(spark.createDataFrame([], "a long, b long")).count() == 0


# 10 Mixing


def brute_targets(sizes, weights, most):
    names = sorted(sizes, key=lambda s: (s is None, s or ""))
    w = {s: weights[i % len(weights)] for i, s in enumerate(names)}
    total, capped = float(sum(sizes.values())), set()
    while True:
        free = [s for s in names if s not in capped]
        rest = total - sum(most * sizes[s] for s in capped)
        t = {s: rest * w[s] / sum(w[x] for x in free) for s in free}
        over = {s for s in free if t[s] > most * sizes[s] + 1e-9}
        if not over:
            return {**{s: float(most * sizes[s]) for s in capped}, **t}
        capped |= over


def test_targets_and_takes(spark, real, docs):
    small = real.withColumn("source", F.when(F.col("doc_id") < 3, "b").when(F.col("doc_id") < 30, "c").when(F.col("doc_id") < 40, F.lit(None)).when(F.col("doc_id") < 60, "Z").otherwise("a"))
    for df, near in ((real, 0.02), (small, 0.05), (docs, None)):
        got = mixing.mix(df).toPandas()
        again = mixing.mix(df.repartition(3)).toPandas()
        key = lambda g: sorted(map(str, g[["doc_id", "size", "taken"]].itertuples(index=False)))
        assert key(got) == key(again)
        got["source"] = got["source"].where(got["source"].notna(), None)
        sizes = {(None if k != k else k): int(v) for k, v in got.groupby("source", dropna=False)["size"].sum().items()}
        want = brute_targets(sizes, (1, 2, 3), 3)
        assert (got["taken"] <= 3 * got["size"]).all() and (got["taken"] >= 0).all()
        for s, g in got.groupby("source", dropna=False):
            s = None if s != s else s
            assert math.isclose(g["target"].iloc[0], want[s], rel_tol=1e-9, abs_tol=1e-9)
            if near and want[s]:
                assert abs(g["taken"].sum() / want[s] - 1) < near, (s, g["taken"].sum(), want[s])
        texts = {r["doc_id"]: r["text"] for r in df.select("doc_id", "text").collect()}
        assert all(len(re.findall(r"[^\x20\x09-\x0D]+", texts[None if i != i else i] or "")) == n for i, n in zip(got["doc_id"], got["size"], strict=True))


def brute_sainte_lague(weights, seats):
    out = [0] * len(weights)
    for _ in range(seats):
        best = max((w / (n + 0.5), -i) for i, (w, n) in enumerate(zip(weights, out, strict=True)) if w > 0)
        out[-best[1]] += 1
    return out


def test_apportionment(spark):
    rng = np.random.default_rng(4)
    cases = [(list(map(float, rng.integers(0, 1000, n))), s) for n, s in ((1, 5), (3, 7), (5, 0), (8, 3), (12, 100), (20, 1000), (7, 2))]
    data = [(c, i, w, s) for c, (ws, s) in enumerate(cases) for i, w in enumerate(ws)]
    df = spark.createDataFrame(data, "c int, i int, w double, s long")
    got = {(r["c"], r["i"]): r["q"] for r in mixing.apportion(df, ["c"], ["i"], "w", "s", "q").collect()}
    for c, (ws, s) in enumerate(cases):
        assert [got[c, i] for i in range(len(ws))] == (brute_sainte_lague(ws, s) if any(ws) else [0] * len(ws)), c


def test_applied_mix_has_the_words_it_takes(real, docs):
    for df in (real, docs):
        want = mixing.mix(df).groupBy("source").agg(F.sum("taken").alias("n")).collect()
        out = mixing.apply_mix(df)
        assert out.columns == df.columns
        got = {r["source"]: r["n"] for r in out.groupBy("source").agg(F.sum(mixing.word_count(F.col("text"))).alias("n")).collect()}
        for r in want:
            assert abs((got.get(r["source"]) or 0) - r["n"]) <= 2  # of rows with one id what can't be shared evenly is left out


def test_stage_mixes_whole_documents(spark, real, docs):
    stage = dict(corpus_pipeline.STAGES)["mixture"]
    for df in (real, docs, real.unionByName(real), docs.unionByName(docs)):
        out = stage(spark, df, "")
        assert out.columns == df.columns
        have, got = defaultdict(int), defaultdict(int)
        for n, rows_ in ((have, df), (got, out)):
            for r in rows_.collect():
                n[r] += 1
        assert set(got) <= set(have) and all(n <= 3 * have[r] for r, n in got.items())
        size = lambda r: len(re.findall(r"[^\x20\x09-\x0D]+", r["text"] or ""))
        sources, words, longest, count = defaultdict(int), defaultdict(int), defaultdict(int), defaultdict(int)
        for r, n in have.items():
            sources[r["source"]] += n * size(r)
            count[r["source"]] += n
            longest[r["source"]] = max(longest[r["source"]], size(r))
        for r, n in got.items():
            words[r["source"]] += n * size(r)
        blocks = max(1, sum(sources.values()) // (len(sources) * 4096))
        for s, want in brute_targets(sources, (1, 2, 3), 3).items():
            assert abs(words[s] - want) <= -(-count[s] // 500) * (longest[s] / 2 + blocks) + blocks, s


# Pipeline


def test_pipeline_stages(spark, docs):
    from pyspark.sql import DataFrame

    now: DataFrame = docs
    for name, stage in corpus_pipeline.STAGES[:-1]:
        now = spark.createDataFrame(stage(spark, now, "/root/testdata/sf0.001").collect(), now.schema)
        assert now.columns == docs.columns, name
    assert "sequence_id" in corpus_pipeline.STAGES[-1][1](spark, now, "/root/testdata/sf0.001").columns


def test_pipeline_keeps_clean_documents(spark):
    d = "/root/testdata/sf0.01"
    docs = spark.read.parquet(f"{d}/documents.parquet")
    assert corpus_pipeline.language(spark, docs, d).count() == docs.count()
    tox = corpus_pipeline.toxicity_filter(spark, docs, d)
    clean = spark.read.parquet(f"{d}/labels.parquet").where("toxic = 0")
    assert tox.join(clean, "doc_id").count() == docs.join(clean, "doc_id").count()
    near = corpus_pipeline.near_copies(spark, docs, d).toPandas()
    groups = shingles.near_groups(docs).toPandas()
    assert sorted(near["doc_id"]) == sorted(set(groups["component_id"]))
    twice = corpus_pipeline.near_copies(spark, docs.unionByName(docs), d).toPandas()
    assert sorted(twice["doc_id"]) == sorted(near["doc_id"])


def brute_kept(rows_):
    """Rows that stay: (id, text) pairs, of each group of like texts the one with the least id, nulls last."""
    parts = [(t or "").lower().split() for _, t in rows_]
    sets = [{tuple(p[i : i + 5]) for i in range(max(1, len(p) - 4))} for p in parts]
    root = list(range(len(rows_)))
    for i in range(len(rows_)):
        for j in range(i):
            if len(sets[i] & sets[j]) >= 0.8 * len(sets[i] | sets[j]):
                a, b = root[i], root[j]
                root = [b if r == a else r for r in root]
    groups = defaultdict(set)
    for r, row in zip(root, rows_, strict=True):
        groups[r].add(row)
    return [(len({row for row in g if (row[0] is None, row[0] or 0) == least}), least[1] if not least[0] else None, g) for g in groups.values() for least in [min((row[0] is None, row[0] or 0) for row in g)]]


def test_near_copies_come_through_simhash_and_its_trees(spark, real, monkeypatch):
    """Without bands the trees still bring together what they can: a few words of many changed."""
    words = [f"w{i}" for i in range(3000)]
    near = [*words[:1500], "new", *words[1501:]]
    made = spark.createDataFrame([(10**6 + i, " ".join(t), None, None, None) for i, t in enumerate((words, near, words[::-1]))], DOCS)
    docs = real.limit(200).unionByName(made)
    linked, links = [], simhash.links
    monkeypatch.setattr(simhash, "links", lambda *a, **k: linked.append(1) or links(*a, **k))
    monkeypatch.setattr(shingles, "bands_of", lambda *a: np.zeros(0, np.int64))
    kept = {r["doc_id"] for r in corpus_pipeline.near_copies(spark, docs, "").collect()}
    assert linked and 10**6 in kept and 10**6 + 1 not in kept and 10**6 + 2 in kept


def test_every_pair_of_a_wide_bucket_is_compared(spark, monkeypatch):
    """All texts in one bucket of many chunks: near copies are found wherever they are dealt to, and a large group's strays too."""
    rng = np.random.default_rng(11)
    word = [f"w{i}" for i in range(500)]
    texts = [" ".join(rng.choice(word, 60)) for _ in range(20)]
    data = [(i, t) for i, t in enumerate(texts)] + [(100 + i, "also " + t) for i, t in enumerate(texts)]
    data += [(200 + i, f"{texts[0]} n{i}") for i in range(12)]
    far = texts[0].split()
    data += [(300 + i, " ".join([*far[: 60 - 3 * i], *[f"v{j}" for j in range(3 * i)]])) for i in range(1, 9)]
    monkeypatch.setattr(shingles, "bands_of", lambda *a: np.array([7], np.int64))
    df = spark.createDataFrame([(i, t, "en", "a", 1) for i, t in data], DOCS).repartition(3)
    want = {min(i for i, _ in group): {i for i, _ in group} for _, _, group in brute_kept(data)}
    for chunk in (1, 2, 5):
        got = defaultdict(set)
        for r in shingles.near_groups(df, chunk=chunk).collect():
            got[r["component_id"]].add(r["doc_id"])
        assert got == want, chunk


def test_one_row_of_each_group_stays_whatever_the_ids(spark):
    rng = np.random.default_rng(5)
    word = [f"w{i}" for i in range(60)]
    texts = [" ".join(rng.choice(word, 40)) for _ in range(8)]
    near = [t + " more" for t in texts[:3]]
    data = [(None, t) for t in texts[:6]] + [(7, texts[6]), (7, texts[7]), (3, near[0]), (None, near[1]), (None, texts[1]), (7, texts[6]), (5, None), (4, ""), (None, " \t")]
    df = messy(spark.createDataFrame([(i, t, "en", "a", 1) for i, t in data], DOCS)).repartition(3)
    out = shingles.keep_one(df)
    assert out.columns == df.columns
    got = [(r["doc_id"], r["text"]) for r in out.collect()]
    want = brute_kept(data)
    assert len(got) == len(want) == len(set(got))
    for _, least, group in want:
        stay = [row for row in got if row in group]
        assert len(stay) == 1 and stay[0][0] == least
    few = shingles.MOST_SENT
    try:
        shingles.MOST_SENT = -1  # the way beyond the broadcast
        assert sorted(map(str, got)) == sorted(str((r["doc_id"], r["text"])) for r in shingles.keep_one(df).collect())
    finally:
        shingles.MOST_SENT = few


def test_stages_of_the_pipeline_by_their_models(spark, real, tmp_path):
    """Language, toxicity and packing stages against their operators, row by row."""
    d = "/root/testdata/sf0.01"
    docs = real.withColumn("doc_id", F.when(F.col("doc_id") % 11 == 0, F.lit(None)).otherwise(F.col("doc_id")))
    model = langid.fit(docs.where(~held_out(F.col("doc_id"))))
    every = [(r["doc_id"], r["text"]) for r in docs.collect()] + [(None, None), (1, "12 !"), (2, "")]
    df = spark.createDataFrame([(i, t, None, None, None) for i, t in every], DOCS)
    both = docs.unionByName(df.where("text is null or length(text) < 5"))
    got = sorted(str((r["doc_id"], r["text"])) for r in corpus_pipeline.language(spark, both, d).collect())
    assert got == sorted(str((r["doc_id"], r["text"])) for r in both.collect() if not model.predict(r["text"])[2])
    tox = toxicity.fit(docs, spark.read.parquet(f"{d}/labels.parquet"))
    got = sorted(str((r["doc_id"], r["text"])) for r in corpus_pipeline.toxicity_filter(spark, docs, d).collect())
    assert got == sorted(str((i, t)) for i, t in every[:-3] if tox.score(t) < 0.5)


def test_stage_drops_what_is_alike_and_nothing_else(spark, real):
    def five(text):
        parts = (text or "").lower().split()
        return {tuple(parts[i : i + 5]) for i in range(max(1, len(parts) - 4))}

    words = [f"w{i}" for i in range(200)]
    far = [*words[:60], "new", *words[61:130], "new", *words[131:]]  # two words of 200: similarity 186 of 206
    less = [("new" if i % 45 == 20 else w) for i, w in enumerate(words)]  # four of 200: similarity 176 of 216
    odd = [("new" if i % 38 == 20 else w) for i, w in enumerate(words)]  # five of 200: 171 of 221, below 0.8
    made = spark.createDataFrame([(10**6 + i, " ".join(t).upper(), None, None, None) for i, t in enumerate((words, far, less, odd))], DOCS)
    data = [(r["doc_id"], five(r["text"])) for r in real.unionByName(made).collect()]
    data.sort()
    meets, root = defaultdict(list), list(range(len(data)))

    def find(i):
        while root[i] != i:
            i = root[i]
        return i

    for i, (_, a) in enumerate(data):
        for j in {j for s in a for j in meets[s]}:
            if len(a & data[j][1]) >= 0.8 * len(a | data[j][1]):
                x, y = find(i), find(j)
                root[max(x, y)] = min(x, y)
        for s in a:
            meets[s].append(i)
    want = sorted(data[i][0] for i in range(len(data)) if find(i) == i)
    assert 10**6 + 1 not in want and 10**6 + 2 not in want and 10**6 + 3 in want
    stage = dict(corpus_pipeline.STAGES)["near_duplicates"]
    assert sorted(r["doc_id"] for r in stage(spark, real.unionByName(made), "").collect()) == want


def test_pipeline_on_an_empty_table(spark, tmp_path):
    spark.createDataFrame([], DOCS).write.parquet(str(tmp_path / "documents.parquet"))
    spark.createDataFrame([], LABELS).write.parquet(str(tmp_path / "labels.parquet"))
    assert corpus_pipeline.run(spark, str(tmp_path)).count() == 0


def test_queries_carry_the_contract_columns(spark):
    want = json.loads(
        '{"op1": "doc_id n_chars edited_sha256 fingerprint edited_fingerprint near_edited near_next", "op2": "doc_id held_out lang_pred score", "op3": "doc_id size text_crc32 law shard slot grown_shard",'
        '"op4": "query_id rank vec_id score", "op5": "page_id url text n_chars", "op6": "doc_id held_out score predicted", "op7": "page_id host path rule verdict",'
        '"op8": "doc_id piece start length ids_crc32 sequence_id offset", "op9": "doc_id fingerprint component_id", "op10": "doc_id size source_size target taken"}'
    )
    for name, f in queries.queries().items():
        assert set(want[name.split("_")[0]].split()) <= set(f(spark, "/root/testdata/sf0.001").columns), name
