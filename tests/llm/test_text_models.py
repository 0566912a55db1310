import itertools
import random
from html.parser import HTMLParser

import numpy as np
import pytest
from pyspark.sql import functions as F

from chunkflow.llm import op1_toxicity as tox
from chunkflow.llm import op2_html as html
from chunkflow.llm import op3_quality as qual
from chunkflow.llm import op4_langid as lang
from chunkflow.llm.bytecnn import WINDOW, ByteCnn, cut, windows
from chunkflow.llm.queries import QUERIES

SF = "/root/testdata/sf0.01"
EDGE = [(1, None), (2, ""), (3, " \n\t"), (4, "12 34 !!"), (5, "a"), (None, "some plain words"), (6, "x" * 300_000), (7, "same row"), (7, "same row")]


# --- toxicity


def test_folding_and_borders():
    m = tox.ToxicityModel({("idiot", True): 7.0, ("clown", False): 7.0}, exceptions=("clown fish",))
    a = m.automaton()
    found = lambda t: [t[x:y] for x, y, _ in tox.spans(a, t)]
    assert found("an 1D10T here") == ["1D10T"] and found("ѕо іdіоt!") == ["іdіоt"] and found("ｉｄｉｏｔ$$$") == ["ｉｄｉｏｔ"]
    assert found("idiots") == ["idiot"] and found("clowns clown") == ["clown"] and not found("unidiot 10107")
    assert not found("a clown fish") and found("") == []


def test_lexicon_is_learned_and_normalised_by_length():
    r = random.Random(1)
    word = lambda: "".join(r.choices("abcdefgh", k=6))
    clean = [(i, " ".join(word() for _ in range(80)), "0") for i in range(200)]
    bad = [(i + 500, " ".join(word() for _ in range(40)) + " zorgly " + " ".join(word() for _ in range(40)), "1") for i in range(60)]
    m = tox.learn(clean + bad)
    assert any(t.startswith("zorg") for t, _ in m.terms)
    a = m.automaton()
    short, long = tox.signal(a, "you zorgly"), tox.signal(a, "you zorgly " + "word " * 2000)
    assert short[0] > long[0] > 0 == tox.signal(a, "nothing")[0]


def test_short_words_and_exceptions_are_learned():
    r = random.Random(5)
    filler = lambda: " ".join("".join(r.choices("abcdefgh", k=6)) for _ in range(30))
    clean = [(i, f"{filler()} {'zorgly orchid' if i % 40 == 0 else ''} {filler()}", "0") for i in range(400)]
    bad = [(i + 900, f"{filler()} {'zorgly' if i % 2 else 'vex'} {filler()}", "1") for i in range(120)]
    m = tox.learn(clean + bad)
    assert ("vex", False) in m.terms and "zorgly orchid" in m.exceptions and any(t.startswith("zorg") and w > 4.5 for (t, _), w in m.terms.items())
    a = m.automaton()
    assert tox.spans(a, "a zorgly orchid") == [] != tox.spans(a, "zorgly, orchid") and tox.spans(a, "vexed") == []


def test_spans_equal_brute_force():
    r = random.Random(6)
    terms, phrases = {("idiot", True): 7.0, ("ass", False): 5.0, ("clown", False): 6.0}, ("clown fish", "an idiot savant", "fish ass")
    a = tox.ToxicityModel(terms, exceptions=phrases).automaton()

    def brute(text):
        low, folded = tox.fold(text)
        at = lambda t: [k for k in range(len(folded)) if folded.startswith(t, k)]
        edge = lambda k: not (0 <= k < len(low) and low[k].isalpha())
        over = [(k, k + len(p)) for p in phrases for k in at(p) if edge(k - 1) and edge(k + len(p))]
        hits = [(k, k + len(t), w) for (t, stem), w in terms.items() for k in at(t) if edge(k - 1) and (stem or edge(k + len(t))) and any(c.isalpha() for c in low[k : k + len(t)])]
        return sorted(h for h in hits if not any(x <= h[0] and h[1] <= y for x, y in over))

    for _ in range(400):
        text = "".join(r.choice(["idiot", "1d10t", "a$$", "ass", "clown", " fish", " ", "an ", " savant", "s", ".", "é"]) for _ in range(r.randint(0, 12)))
        assert sorted(tox.spans(a, text)) == brute(text)


def test_toxicity_rows_and_edges(documents):
    m = tox.ToxicityModel({("idiot", True): 7.0})
    got = {(r.doc_id, r.score) for r in tox.score(documents([*EDGE, (9, "you idiot")]), m).collect()}
    assert len(got) == 9 and max(got, key=lambda x: x[1])[0] == 9
    assert tox.score(documents([]), m).count() == 0
    assert all(r.score == 0 for r in tox.score(documents(EDGE), tox.learn([])).collect())


# --- html


def test_cut_is_minimal():
    r = random.Random(2)
    for _ in range(200):
        blocks = [html.Block("x", 0.0, (), r.randint(0, 2), r.randint(1, 6)) for _ in range(r.randint(0, 8))]
        net = [r.uniform(-4, 4) for _ in blocks]
        edges = html.edges_of(blocks)
        pairs = [(i, j, w) for i, e in enumerate(edges) for j, w in e.items() if i < j]
        cost = lambda s: sum(max(x, 0) if not y else max(-x, 0) for x, y in zip(net, s)) + sum(w for i, j, w in pairs if s[i] != s[j])
        least = min(cost(s) for s in itertools.product([0, 1], repeat=len(blocks)))
        for whole in (0, 100):  # with and without settling blocks before the flow
            assert cost(html.smooth(net, edges, whole)) == pytest.approx(least)
    long = [html.Block("x", 0.0, (), k // 9, r.randint(1, 4)) for k in range(30_000)]
    net = [r.uniform(-4, 4) for _ in long]
    assert len(html.smooth(net, html.edges_of(long))) == 30_000
    some = slice(0, 1500)
    assert html.smooth(net[some], html.edges_of(long[some]), 0) == html.smooth(net[some], html.edges_of(long[some]))


class Article(HTMLParser):
    """An independent reading of the table's pages: the text inside their article element."""

    BLOCKS = set("h1 h2 h3 h4 h5 h6 p div article section ul ol li nav footer header".split())

    def __init__(self, page):
        super().__init__()
        self.inside, self.parts = 0, [[]]
        self.feed(page)
        self.close()

    def handle_starttag(self, tag, attrs):
        self.inside += tag == "article"
        if tag == "br":
            self.parts[-1].append(" ")
        elif tag in self.BLOCKS:
            self.parts.append([])

    def handle_endtag(self, tag):
        if tag in self.BLOCKS:
            self.parts.append([])
        self.inside -= tag == "article"

    def handle_data(self, data):
        if self.inside:
            self.parts[-1].append(data)

    def text(self):
        return "\n".join(x for x in (" ".join("".join(p).split()) for p in self.parts) if x)


def test_table_pages_equal_an_independent_reading_and_need_the_edges(spark):
    """All pages of a table against the truth; labels that the flow changes, and the ablation without edges."""
    pages = {r.page_id: r.html for r in spark.read.parquet("/root/testdata/sf0.1/pages.parquet").collect()}
    truth = {i: Article(h).text() for i, h in pages.items()}
    got = {r.page_id: r.text for r in QUERIES["op2_html_extraction"](spark, "/root/testdata/sf0.1").collect()}
    right = sum(got[i] == t for i, t in truth.items())
    weights = html.fit(sorted(pages.values())[: html.SAMPLE_PAGES])
    alone = sum(html.main_text(pages[i], weights, 0, 0) == t for i, t in truth.items())
    moved = 0
    for h in pages.values():
        blocks = html.blocks_of(h)
        net = html.costs(blocks, weights)
        moved += any((x > 0) != y for x, y in zip(net, html.smooth(net, html.edges_of(blocks))))
    assert right == len(pages) and alone < right and moved >= right - alone > 0


def test_classifier_is_fitted_and_neighbours_decide():
    good = "<p>" + "It is a sentence of an article, which goes on and ends. " * 4 + "</p>"
    menu = "<nav><ul>" + "<li><a href=x>Menu</a></li>" * 5 + "</ul></nav>"
    w = html.fit([f"{menu}<article>{good * 4}</article><footer>&copy; us</footer>"] * 30)
    assert not np.allclose(w, html.PRIOR) and np.allclose(html.fit([]), html.PRIOR) and np.allclose(html.fit([menu]), html.PRIOR)
    page = f"<div>{good}<p>Yes</p>{good}</div><div><div><span>Yes</span></div></div><div><a href=1>Home</a></div>"
    kept = html.main_text(page, w).split("\n")
    assert kept.count("Yes") == 1 and "Yes" not in html.main_text(page, w, 0, 0) and "Home" not in kept


PAGE = """<!DOCTYPE html><html><head><title>T</title><style>p{}</style><script>var t="</p><p>no</p>";</script></head><body><header><div>Site</div></header>
<nav><ul><li><a href="/a">a</a></li></ul></nav><div class="ad">Buy this very nice thing today, it is really good.</div><div id="cookie-notice">We use cookies.</div>
<article><h1>Head &amp; tail</h1><p>One&#8217;s   first
sentence.</p><p>Short</p><aside>More on this</aside><form><input><button>Go</button><p>Your mail</p></form><p>Unclosed <b>bold<p>Last &lt;b&gt;</article>
<section id="comments"><article class="comment"><p>A long reader comment that says many things about it.</p></article></section><footer>&copy; x</footer></body></html>"""


def test_main_text():
    assert html.main_text(PAGE) == "Head & tail\nOne’s first sentence.\nShort\nUnclosed bold\nLast <b>"
    for n in range(0, len(PAGE), 7):  # cut off anywhere
        html.main_text(PAGE[:n])
    plain = "<div><p>" + "This is a long paragraph of an article, with a full sentence. " * 5 + "</p><p>" + "And here is another one, which also goes on for a while. " * 4 + "</p></div><div><a href=1>Home</a> <a href=2>News</a></div>"
    assert "long paragraph" in html.main_text(plain) and "Home" not in html.main_text(plain)


ARTICLE = "<article><h1>A heading</h1><p>The first sentence of a long article stands here, complete.</p></article>"


@pytest.mark.parametrize("before", ["<button>Go", "<select><option>a<option>b", "<div><svg><path d=''>", "<nav><a href=x><button>Go</a></nav>", "<video src=x>", "<button>Go<button>Stop</button>", "<object><object></object>"])
def test_element_without_end_tag_leaves_the_article(before):
    want = html.main_text(f"<html><head></head><body>{ARTICLE}</body></html>")
    assert "first sentence" in want
    assert html.main_text(f"<html><head><title>T</title></head><body>{before}{ARTICLE}<p><button>x</button></p></body></html>") == want
    assert html.main_text(f"<!DOCTYPE html><title>T</title><head><meta charset=utf-8><link rel=x>{ARTICLE}") == want


def test_math_is_text():
    page = "<article><p>It holds that <math><mi>x</mi><mo>=</mo><mn>2</mn><annotation>x=2</annotation></math> in every case of this sentence.</p></article>"
    assert html.main_text(page) == "It holds that x=2 in every case of this sentence."


def test_html_edges_and_table(spark):
    rows = [(1, "u", None), (2, None, ""), (None, "u", "<p>" + "x " * 50_000 + "</p>"), (3, "u", "no tags at all, just a sentence that ends."), (3, "u", "<<<>>> & <p"), (4, "u", "<article>" * 3000 + "deep</article>")]
    got = html.extract(spark.createDataFrame(rows, "page_id long, url string, html string").withColumn("text", F.lit("clash")))
    out = got.collect()
    assert len(out) == 6 and all(r.n_chars == len(r.text) for r in out) and got.columns == ["page_id", "url", "text", "n_chars"]
    assert {r.page_id: r.text for r in out}[1] == ""
    assert html.extract(spark.createDataFrame([], "page_id long, url string, html string")).count() == 0
    pages = QUERIES["op2_html_extraction"](spark, SF)
    assert pages.count() == 250 and pages.where("n_chars = 0").count() < 5


# --- networks


def test_windows_cover_every_byte():
    sizes = [0, 1, WINDOW - 1, WINDOW, WINDOW + 1, 1000]
    offsets = np.r_[0, np.cumsum(sizes)]
    raw = np.arange(offsets[-1]).astype(np.uint8)
    for stride in (WINDOW, 200):
        start, owner = windows(raw, offsets, stride=stride)
        seen = np.zeros(len(raw), bool)
        for s, o in zip(start, owner):
            seen[s : min(s + WINDOW, offsets[o + 1])] = True
        assert seen.all() and set(owner) == set(range(len(sizes)))
        x = cut(raw, start, offsets[1:][owner])
        assert x.shape == (len(start), WINDOW) and (x[0] == 0).all()


def test_filters_equal_a_plain_convolution_and_gradients_are_right():
    net = ByteCnn(3, widths=(2, 3), filters=4, dim=3)
    x = np.random.default_rng(1).integers(0, 256, (5, 12), dtype=np.uint8)
    want = []
    for w in net.widths:
        e = net.params["emb"][x]
        h = np.stack([e[:, i : i + w].reshape(5, -1) @ net.params[f"w{w}"] for i in range(12 - w + 1)], 1)
        want.append(np.maximum(h.max(1) + net.params[f"b{w}"], 0))
    assert np.allclose(net.pooled(x), np.concatenate(want, 1), atol=1e-5)
    y, weight = np.array([0, 1, 2, 0, 1]), np.ones(5, np.float32)
    net.params = {k: v.astype(np.float64) for k, v in net.params.items()}

    def loss():
        z = net.logits(x)
        return -np.mean((z - np.log(np.exp(z).sum(1, keepdims=True)))[np.arange(5), y])

    g = net._gradient(x, y, None, weight)
    for name in ("w2", "out", "bias", "b3"):
        i = tuple(0 for _ in net.params[name].shape)
        old, step = net.params[name][i], 1e-4
        net.params[name][i] = old + step
        up = loss()
        net.params[name][i] = old - step
        down = loss()
        net.params[name][i] = old
        assert (up - down) / (2 * step) == pytest.approx(float(g[name][i]), abs=1e-3)


def test_language_accuracy_and_edges(spark, documents):
    docs = spark.read.parquet(f"{SF}/documents.parquet")
    model = lang.learn(docs)
    got = lang.predict(docs, model).join(docs.select("doc_id", "lang"), "doc_id").where(lang.held_out())
    assert got.where("lang = lang_pred").count() / got.count() > 0.95
    out = lang.predict(documents(EDGE), model).collect()
    assert len(out) == len(EDGE) and all((r.lang_pred == "und") == (r.score == 0) for r in out)
    assert {r.doc_id for r in out if r.lang_pred == "und"} == {1, 2, 3, 4}
    assert lang.predict(documents([]), model).count() == 0
    assert [r.lang_pred for r in lang.predict(documents(EDGE), lang.learn(documents([]))).collect()] == ["und"] * len(EDGE)


def test_quality_accuracy_and_edges(spark, documents):
    got = QUERIES["op3_quality_classifier"](spark, SF)
    labels = spark.read.parquet(f"{SF}/labels.parquet")
    joined = got.join(labels, "doc_id").where("held_out")
    assert joined.where("predicted = quality").count() / joined.count() > 0.9
    model = qual.train([(i, t, "1") for i, t in enumerate(["a good line of words %d" % k for k in range(20)])] + [(i, t, "0") for i, t in enumerate([f"### $$$ %%% {k}" for k in range(20)])])
    out = qual.score(documents(EDGE), model).collect()
    assert len(out) == len(EDGE) and all(0 <= r.score <= 1 for r in out)
    assert [r.score for r in qual.score(documents([(1, "x")]), qual.train([])).collect()] == [0.5]


def test_quality_equals_brute_force_and_rests_on_its_filters(documents):
    """Every chunk of a text convolved one by one; without filters all texts of a size score alike."""
    r = random.Random(8)
    texts = ["", "a", "é" * 130] + ["".join(r.choices("abc #\n", k=n)) for n in (239, 240, 241, 700, 3000)]
    model = qual.train([(i, "".join(r.choices("abc ", k=400)), "1") for i in range(20)] + [(i + 50, "".join(r.choices("ab#$", k=400)), "0") for i in range(20)])
    p, out = model.net.params, []
    for t in texts:
        raw = t.encode()
        starts = sorted({min(k, max(len(raw) - WINDOW, 0)) for k in range(0, max(len(raw) - (WINDOW - qual.STRIDE), 1), qual.STRIDE)})
        rows = []
        for s in starts:
            x = np.frombuffer(raw[s : s + WINDOW].ljust(WINDOW, b"\0"), np.uint8)
            h = np.concatenate([np.maximum(np.max([p["emb"][x[i : i + w]].ravel() @ p[f"w{w}"] for i in range(WINDOW - w + 1)], axis=0) + p[f"b{w}"], 0) for w in qual.WIDTHS])
            rows.append(np.r_[h, h @ (p["out"][:, 1] - p["out"][:, 0])])
        h = np.array(rows)
        f = np.clip((np.r_[h.max(0), h.mean(0), h.min(0)] - model.center) / model.scale, -8, 8)
        out.append(1 / (1 + np.exp(-(f @ model.weights[1:] + model.weights[0]))))
    got = {r.doc_id: r.score for r in qual.score(documents(list(enumerate(texts))), model).collect()}
    assert [got[i] for i in range(len(texts))] == pytest.approx(out, abs=1e-3)
    zeroed = ByteCnn(2, widths=qual.WIDTHS, filters=qual.FILTERS, params={k: v * 0 if k[0] == "w" else v for k, v in p.items()})
    blind = qual.QualityModel(zeroed, model.weights, model.center, model.scale)
    assert len({round(x.score, 9) for x in qual.score(documents(list(enumerate(texts))), blind).collect()}) == 1


def test_language_equals_brute_force(documents):
    net = ByteCnn(2, widths=(3, 5), filters=4, seed=3)
    texts = ["word", "some words " * 40, "ä" * 121]
    want = []
    for t in texts:
        raw = t.encode()
        starts = [min(k, max(len(raw) - WINDOW, 0)) for k in range(0, max(len(raw), 1), WINDOW)]
        z = np.mean([net.logits(np.frombuffer(raw[s : s + WINDOW].ljust(WINDOW, b"\0"), np.uint8)[None])[0] for s in starts], axis=0)
        q = np.exp(z - z.max())
        want.append((["aa", "bb"][z.argmax()], (q / q.sum()).max()))
    got = {r.doc_id: r for r in lang.predict(documents(list(enumerate(texts))), (net, ["aa", "bb"])).collect()}
    assert [got[i].lang_pred for i in range(3)] == [w[0] for w in want] and [got[i].score for i in range(3)] == pytest.approx([w[1] for w in want], abs=1e-4)


def test_very_long_texts_and_clashing_columns(documents):
    rows = [(1, "plain words of a text " * 60_000), (2, None), (3, "x")]
    df = documents(rows)
    for c in ("id", "score", "label", "lang_pred", "lettered", "held_out", "signal", "predicted", "quality"):
        df = df.withColumn(c, F.lit("clash"))
    net = (ByteCnn(2, widths=(3, 5), filters=4), ["aa", "bb"])
    model = qual.train([(i, f"good words {i}", "1") for i in range(8)] + [(i, f"### {i}", "0") for i in range(8, 16)])
    for out in (tox.score(df, tox.ToxicityModel({("plain", True): 5.0})), qual.score(df, model), lang.predict(df, net)):
        assert sorted(r.doc_id for r in out.collect()) == [1, 2, 3]
    carried = lang.predict(df, net, carry=df.columns).select("row.*")
    assert carried.columns == df.columns and {r.doc_id: r.text for r in carried.collect()} == {i: t for i, t in rows}


def test_held_out_toxicity(spark):
    got = QUERIES["op1_toxicity"](spark, SF).join(spark.read.parquet(f"{SF}/labels.parquet"), "doc_id").where("held_out")
    assert got.where("predicted = toxic").count() / got.count() > 0.9
