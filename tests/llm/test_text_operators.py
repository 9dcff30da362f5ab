"""Language, quality, personal data, pages and tokens."""

import random
import re
from collections import Counter

import numpy as np
import pytest
from pyspark.sql import functions as F

from nearstring.llm import html_text, language_id, pii, quality, sentencepiece_tokens
from nearstring.llm.boosting import boost

# --- language


def test_language_held_out_accuracy(spark, medium):
    found = language_id.op1_language_id(spark, medium)
    truth = spark.read.parquet(f"{medium}/documents.parquet").select("doc_id", "lang")
    r = found.join(truth, "doc_id").where("held_out and lang is not null").agg(F.avg((F.col("lang") == F.col("lang_pred")).cast("int")), F.min("score"), F.max("score")).first()
    assert r[0] > 0.97 and 0 <= r[1] <= r[2] <= 1
    assert found.count() == truth.count()


def test_filters_hold_every_gram():
    rng = np.random.default_rng(1)
    sets = [rng.integers(0, 2**63, 500).astype(np.uint64) for _ in range(70)]
    model = language_id.build([f"l{i:02}" for i in range(70)], sets, language_id.Settings())
    for k, own in enumerate(sets):
        hit = np.full((len(own), model.slices.shape[1]), ~np.uint64(0))
        for at in language_id._positions(own, len(model.slices), 3):
            hit &= model.slices[at]
        assert ((hit[:, k // 64] >> np.uint64(k % 64)) & np.uint64(1)).all()
    assert model.false_rate.max() < 0.05


def test_a_hundred_languages(spark):
    rng = np.random.default_rng(4)
    names = [f"l{i:03}" for i in range(100)]
    model = language_id.build(names, [rng.integers(0, 2**63, 60_000).astype(np.uint64) for _ in names], language_id.Settings())
    assert model.slices.nbytes <= 64 << 20 and model.false_rate.max() < 0.01
    wide = language_id.build([f"l{i}" for i in range(1024)], [rng.integers(0, 2**63, 300).astype(np.uint64) for _ in range(1024)], language_id.Settings(most_bytes=1 << 20))
    assert wide.slices.nbytes <= 1 << 20
    letters = [chr(0x4E00 + i) for i in range(800)]
    rows = [(i, " ".join("".join(letters[(i % 100) * 8 + int(x)] for x in rng.integers(0, 8, 5)) for _ in range(30)), names[i % 100]) for i in range(1500)]
    docs = spark.createDataFrame(rows, "doc_id long, text string, lang string")
    found = language_id.predict(docs, language_id.fit(docs)).join(docs, "doc_id").where("held_out").agg(F.avg((F.col("lang") == F.col("lang_pred")).cast("int"))).first()[0]
    assert found > 0.9


def test_letters():
    assert [language_id.has_letter(t) for t in ("½ ²", "½ a", "", "12 _!", "é", "日")] == [False, True, False, False, True, True]


def test_language_odd_cases(odd, no_docs, spark, small):
    model = language_id.fit(spark.read.parquet(f"{small}/documents.parquet"))
    found = {(r.doc_id, r.lang_pred) for r in language_id.predict(odd, model).collect()}
    assert {(1, "und"), (2, "und"), (3, "und"), (4, "und")} <= found and len(found) == 10
    assert (5, "en") in found
    assert language_id.predict(no_docs, language_id.fit(no_docs)).count() == 0
    assert {r.lang_pred for r in language_id.predict(odd, language_id.fit(no_docs)).collect()} == {"und"}


# --- quality


def test_quality_held_out_accuracy(spark, medium):
    found = quality.op4_quality_classifier(spark, medium)
    labels = spark.read.parquet(f"{medium}/labels.parquet")
    rows = found.join(labels, "doc_id").where("held_out").select("score", "predicted", "quality").toPandas()
    assert (rows.predicted == rows.quality).mean() > 0.95
    good, bad = rows.score[rows.quality == 1].to_numpy(), rows.score[rows.quality == 0].to_numpy()
    assert (good[:, None] > bad[None, :]).mean() > 0.97
    assert rows.score.between(0, 1).all()


def test_normal_equations_are_the_whole_sum(spark):
    rng = np.random.default_rng(2)
    model = quality.Model(np.zeros(len(quality.NAMES)), np.ones(len(quality.NAMES)), rng.normal(size=(len(quality.NAMES), 8)), rng.uniform(0, 6, 8), np.zeros(9))
    x, y = rng.normal(size=(200, len(quality.NAMES))), rng.integers(0, 2, 200).astype(float)
    df = spark.createDataFrame([(a.tolist(), float(b)) for a, b in zip(x, y)], "x array<double>, y double").repartition(5)
    parts = df.mapInArrow(quality._sums(model), "left binary, right binary").collect()
    left, right = sum(np.frombuffer(p["left"]) for p in parts).reshape(9, 9), sum(np.frombuffer(p["right"]) for p in parts)
    z = model.features(x)
    assert np.allclose(left, z.T @ z) and np.allclose(right, z.T @ y)


def test_isotonic_is_the_nearest_rising_curve():
    x, y = quality.isotonic(np.array([1.0, 2, 2, 3, 4]), np.array([0.0, 1, 0, 0, 1]))
    assert y.tolist() == pytest.approx([0, 1 / 3, 1]) and (np.diff(x) > 0).all()


def test_random_features_approach_the_kernel():
    rng = np.random.default_rng(3)
    d, width = len(quality.NAMES), 3.5
    model = quality.Model(np.zeros(d), np.ones(d), rng.normal(size=(d, 20_000)) / width, rng.uniform(0, 2 * np.pi, 20_000), np.zeros(20_001))
    x = rng.normal(size=(6, d))
    z = model.features(x)[:, :-1]
    kernel = np.exp(-((x[:, None] - x[None]) ** 2).sum(axis=2) / (2 * width**2))
    assert np.abs(z @ z.T - kernel).max() < 0.05


def test_trigrams_of_long_texts():
    words = [f"w{i}" for i in range(3000)]
    at = quality.NAMES.index("repeat_halves")
    assert quality.statistics(" ".join(words))[at] == 0
    assert quality.statistics(" ".join(words * 2))[at] == pytest.approx(1 - 3000 / 5998, abs=1e-3)


def test_quality_odd_cases(odd, no_docs, spark):
    labels = spark.createDataFrame([(1, 1, 0), (2, 0, 0), (3, None, 0), (None, 1, 0), (5, 1, 1), (7, 1, 0)], "doc_id long, quality int, toxic int")
    model = quality.fit(odd, labels)
    rows = quality.scored(odd, model, ["doc_id", "held_out"]).collect()
    assert len(rows) == 11 and all(0 <= r.score <= 1 for r in rows)
    assert len({r.score for r in rows if r.doc_id in (7, 8)}) == 1
    empty = quality.fit(no_docs, labels.limit(0))
    assert {r.score for r in quality.scored(odd, empty, ["doc_id"]).collect()} == {0.5}
    assert quality.scored(no_docs, empty, ["doc_id"]).count() == 0


# --- personal data


def plain_spans(t):
    out = [(*m.span(), "email") for m in re.finditer(r"[A-Za-z0-9._%+-]+@[A-Za-z0-9-]+(\.[A-Za-z0-9-]+)+", t)]
    out += [(*m.span(), "ip") for m in re.finditer(r"[0-9]+(\.[0-9]+)(\.[0-9]+)(\.[0-9]+)", t) if all(int(p) <= 255 for p in m[0].split("."))]
    for m in re.finditer(r"[0-9]([\x20-]?[0-9])+", t):
        d = [int(c) for c in m[0] if c.isdigit()][::-1]
        if 14 <= len(d) <= 19 and sum(sum(divmod(x * (1 + i % 2), 10)) for i, x in enumerate(d)) % 10 == 0:
            out.append((*m.span(), "card"))
    out += [(*m.span(), "phone") for m in re.finditer(r"\+[0-9][\x20().0-9-]+[0-9]", t) if 10 <= sum(c.isdigit() for c in m[0]) <= 15]
    return sorted(out, key=lambda s: (s[0], pii.KINDS.index(s[2])))


def test_base_spans_are_those_of_the_patterns():
    rnd = random.Random(3)
    bits = ["1", "2", "25", "255", "256", ".", ".", " ", "-", "+", "(", ")", "@", "a", "b.c", "é", "_", "4111111111111111", "+1 (555) 555-1234", "x@y.z", "%", "00"]
    for _ in range(20_000):
        t = "".join(rnd.choice(bits) for _ in range(rnd.randint(0, 14)))
        assert pii.base_spans(t) == plain_spans(t)


def test_long_runs_take_linear_time():
    assert pii.base_spans("1" * 300_000 + "." * 1000 + "a" * 300_000 + "@" * 1000 + "+1" * 100_000) == []
    assert isinstance(pii.proposals("1 " * 100_000 + "a" * 200_000 + " at " * 1000), list)


def test_pii_query(spark, small):
    texts = {r.doc_id: r.text for r in spark.read.parquet(f"{small}/documents.parquet").collect()}
    for r in pii.op7_pii(spark, small).collect():
        base = plain_spans(texts[r.doc_id])
        assert (r.n_email, r.n_ip, r.n_card, r.n_phone) == tuple(sum(k == kind for *_, k in base) for kind in pii.KINDS)
        assert set(pii._listed(base).split(",")) <= set(r.spans.split(","))


def test_looser_formats_are_added(spark, medium):
    model = pii.fit(spark.read.parquet(f"{medium}/documents.parquet"))
    assert pii.added("call (555) 123-4567 now", [], model)
    for t in ("on 2024-01-05 at noon", "version 1.2.3 of 2019", "pages 10-12"):
        assert not pii.added(t, [], model)


def test_many_loose_formats_do_not_switch_off(spark):
    rnd = random.Random(5)
    n = lambda a: "".join(rnd.choice("23456789") for _ in range(a))
    rows = []
    for i in range(400):
        rows.append((2 * i, f"note {n(3)} please call +1 ({n(3)}) {n(3)}-{n(4)} or write to al{n(2)}@host.com today"))
        rows.append((2 * i + 1, f"note {n(3)} please call ({n(3)}) {n(3)}-{n(4)} or write to bo{n(2)} (at) host.com today"))
    model = pii.fit(spark.createDataFrame(rows, "doc_id long, text string"))
    kinds = {k for _, _, k in pii.added("please call (555) 234-5678 or write to ann (at) host.com today", [], model)}
    assert kinds == {"phone", "email"}


def loose(rnd, kind):
    n = lambda a: "".join(rnd.choice("23456789") for _ in range(a))
    return {"phone": f"({n(3)}) {n(3)}-{n(4)}", "dots": f"{n(3)}.{n(3)}.{n(4)}", "email": f"al{n(2)} (at) host{n(1)} (dot) com", "bracket": f"bo.{n(2)}[at]mail{n(1)}.org", "ip": f"10[.]{n(2)}[.]{n(2)}[.]{n(1)}"}[kind]


@pytest.mark.parametrize("planted", [0, 40, 400, 2000])
def test_planted_loose_formats(spark, medium, planted):
    """However many a corpus holds, others in held-out texts are found, and numbers that are none are left alone."""
    kinds, lead = ("phone", "dots", "email", "bracket", "ip"), {"p": "please call ", "d": "phone ", "e": "write to ", "b": "mail ", "i": "the server at "}
    docs = spark.read.parquet(f"{medium}/documents.parquet").select("doc_id", "text")
    texts = [r.text for r in docs.where("text is not null").orderBy("doc_id").collect()]

    def hosted(rnd, what, announced):
        t = rnd.choice(texts)[:400].split(" ")
        i = rnd.randrange(len(t) + 1)
        return " ".join(t[:i] + [announced + what] + t[i:])

    rnd = random.Random(planted)
    rows = []
    for i in range(planted):
        kind = rnd.choice(kinds)
        rows.append((10_000_000 + i, hosted(rnd, loose(rnd, kind), lead[kind[0]] * rnd.randint(0, 1))))
    model = pii.fit(docs.union(spark.createDataFrame(rows, "doc_id long, text string")) if rows else docs)
    rnd = random.Random(77)
    for kind in kinds:
        found = 0
        for _ in range(100):
            what = loose(rnd, kind)
            t = hosted(rnd, what, lead[kind[0]] * rnd.randint(0, 1))
            at = t.index(what)
            base = pii.base_spans(t)
            found += any(a <= at + 3 and b >= at + len(what) - 3 for a, b, _ in base + pii.added(t, base, model))
        assert found >= 90, kind
    n = rnd.randint
    none = [f"on {n(1900, 2030)}-{n(1, 12):02d}-{n(1, 28):02d} at noon" for _ in range(100)] + [f"version {n(1, 9)}.{n(0, 20)}.{n(0, 9)} of {n(1990, 2030)}" for _ in range(100)] + [f"pages {n(1, 99)}-{n(100, 300)}" for _ in range(100)]
    assert sum(bool(pii.added(t, [], model)) for t in none) <= 6
    assert sum(len(pii.added(t, pii.base_spans(t), model)) for t in texts) <= 10


def test_examples_are_not_the_first_ones(spark):
    rows = [(i, f"server {i} at 10.{i % 250}.7.{i % 199} is up") for i in range(2000)] + [(i, f"{'very ' * (i % 23)}please write to al{i}@host.com today") for i in range(2000, 2200)]
    settings = pii.Settings(train_rows=2000)
    a, b = (pii.fit(spark.createDataFrame(r, "doc_id long, text string").coalesce(1), settings) for r in (rows, rows[::-1]))
    assert a.thresholds == b.thresholds and a.thresholds["email"] < 1


def test_every_document_is_an_example(spark):
    """No document and no example is drawn: counts add up over more documents than a model was once fitted on."""
    rows = [(i, f"server at 10.{i % 250}.7.{i % 199} is up") for i in range(21_000)]
    docs = spark.createDataFrame(rows, "doc_id long, text string")
    made = pii.examples(docs, 60_000).toPandas()
    assert made["n"].sum() == 5 * len(rows) and len(made) < len(rows)
    few = pii.examples(docs, 100).toPandas()
    assert few["n"].sum() == 5 * len(rows) and len(few) < len(made)


def test_model_is_the_same_however_many_examples(spark):
    """No feature is rounded: examples that the driver gets, that are told apart by their bins, or that are summed where they lie give one model."""
    rows = [(i, f"server at 10.{i % 250}.7.{i % 199} is up, call +1 ({200 + i % 700}) {i % 1000:03d}-{i * 7919 % 10000:04d} or write to al{i % 90}@host.com on page 12 {i % 80} {i * 131 % 100000}") for i in range(600)]
    docs = spark.createDataFrame(rows, "doc_id long, text string")
    exact, few = pii.examples(docs, 60_000).toPandas(), pii.examples(docs, 100).toPandas()
    assert len(few) < len(exact) and few["n"].sum() == exact["n"].sum()
    proposed = {pii.describe(t, s)[15] for _, t in rows for s in pii.proposals(t) if not pii._overlaps(s, pii.base_spans(t)) and not pii.plausible(t[s[0] : s[1]], s[2])}
    assert proposed <= {float(np.frombuffer(x, np.int32)[15]) for x in exact["x"]} and max(proposed) > 1 << 16
    models = [pii.fit(docs, pii.Settings(train_rows=most, rounds=4)) for most in (60_000, len(few), 10)]
    for other in models[1:]:
        assert other.thresholds == models[0].thresholds
        for a, b in zip(models[0].trees.trees, other.trees.trees, strict=True):
            assert np.array_equal(a.feature, b.feature) and np.array_equal(a.cut, b.cut) and np.array_equal(a.value, b.value)


def test_weighted_rows_count_as_equal_rows():
    rng = np.random.default_rng(2)
    x, n = rng.integers(0, 9, size=(300, 3)).astype(float), rng.integers(1, 5, size=300)
    y = (x[:, 0] + x[:, 1] > 8).astype(float)
    one, every = boost(x, y, weight=n.astype(float)), boost(np.repeat(x, n, 0), np.repeat(y, n), weight=np.ones(n.sum()))
    assert np.allclose(one.probability(x), every.probability(x))


def test_redaction():
    t = "x a@b.cd, 10.0.0.1 y"
    assert pii.redact(t, pii.base_spans(t)) == "x [EMAIL], [IP] y"
    assert pii.redact("abcdef", [(1, 4, "card"), (2, 5, "phone")]) == "a[CARD]f"


def test_pii_odd_cases(odd, no_docs):
    model = pii.fit(odd)
    rows = {r.doc_id: r for r in pii.find(odd, model).collect()}
    assert rows[1].spans == "" and rows[9].n_email == 1 and rows[1].redacted is None
    out = pii.redacted(odd, model)
    assert out.columns == odd.columns and out.count() == 11
    assert pii.find(no_docs, pii.fit(no_docs)).count() == 0


def test_trees_learn_an_interaction():
    rng = np.random.default_rng(1)
    x = rng.normal(size=(2000, 4))
    y = ((x[:, 0] > 0) != (x[:, 1] > 0.3)).astype(float)
    p = boost(x, y, rounds=60).probability(x)
    assert ((p > 0.5) == y).mean() > 0.95


# --- pages

PAGE = """<!DOCTYPE html><html><head><title>T</title><style>p{}</style></head><body class="has-sidebar menu-open"><header><h1>Site</h1></header>
<div class="cookie-notice"><p>We use cookies for the site and all of the things that you do on it with us and with the others of our list.</p></div>
<nav><ul><li><a href="/a">Home</a></li></ul></nav><div id="wrap"><div class="content">
<p>The cat sat on the mat and it was not the one that we have seen in the house, but for all of us it is the best of the ones that there was in the world.</p>
<p>Short   &amp; plain&nbsp;one.</p><script>var x = "<p>no</p>";</script><!-- <p>no</p> -->
<p>And this is the other part of the text that we have in the page, which is also long enough for the rules to take it in as the main text of the page for you.</p>
<form><p>Enter the mail that you have for us to send you the news of the week and of the month that is to come for all of you.</p></form></div>
<aside><p>The side of the page has the text that is not of the article and that we do not want to have in the result of it all at any time.</p></aside>
<section class="comments"><p>I think that this is the best of the articles that you have on the site and I am very happy to be here with all of you at this time.</p></section></div>
<div class="advert">Buy the best of all the things that are on the list of the ones that you want to have for the home and for the car and for us.</div>
<footer>&copy; 2020 us</footer></body></html>"""


def test_page_rules():
    text = html_text.main_text(PAGE)
    assert text.split("\n")[1] == "Short & plain one." and len(text.split("\n")) == 3
    assert html_text.main_text("<article><h1>Hi</h1><p>A<br>b <b>c</b></p><p>é&#33;</p></article><footer>x</footer>") == "Hi\nA b c\né!"


def test_page_oddities():
    for page in (None, "", "plain", "<", "<<p>>", "<!-- open", "<script>x", "<p", '<a href="x', "</p></p>", "&amp"):
        assert isinstance(html_text.main_text(page), str)
    assert html_text.main_text("<article>" + "<p>a" * 50_000).count("\n") == 49_999
    html_text.main_text('<a "' * 50_000)


def article(page):
    import html

    body = page.split("<article>")[1].split("</article>")[0]
    blocks = (" ".join(html.unescape(re.sub("<[^>]*>", " ", b)).split()) for b in re.split("</?(?:p|h1)>", body))
    return "\n".join(b for b in blocks if b)


def test_pages_query(spark, small):
    pages = {r.page_id: r.html for r in spark.read.parquet(f"{small}/pages.parquet").collect()}
    for r in html_text.op2_html_text(spark, small).collect():
        assert r.text == article(pages[r.page_id]) and r.n_chars == len(r.text)
    empty = spark.createDataFrame([], "page_id long, url string, html string, text string")
    assert html_text.extract(empty).count() == 0


def block_scores(pages):
    """Precision and recall of blocks on pages without article elements and class names."""
    both = made = wanted = 0
    for page in pages:
        bare = re.sub(r' class="[^"]*"', "", re.sub("</?article>", "", page))
        found, want = (Counter(x.split("\n")) for x in (html_text.main_text(bare), article(page)))
        both, made, wanted = both + sum((found & want).values()), made + sum(found.values()), wanted + sum(want.values())
    return both / max(1, made), both / wanted


def test_text_statistics_decide_bare_pages(spark, medium, monkeypatch):
    pages = [r.html for r in spark.read.parquet(f"{medium}/pages.parquet").collect()]
    precision, recall = block_scores(pages)
    assert precision > 0.97 and recall > 0.88
    monkeypatch.setattr(html_text, "STOP_WORDS", frozenset())
    assert block_scores(pages)[1] < 0.3


def test_open_blocks_follow_their_neighbours():
    long = "this is the text that we have for you and it is as long as it has to be so that all of the rules would take it in as text of the page"
    links = "".join(f'<li><a href="/{i}">one link of many</a></li>' for i in range(4))
    page = f"<ul>{links}</ul><div>Buy it now.</div><h2>Title</h2><p>{long}</p><p>Short.</p><p>{long}</p><p>End.</p><div>© someone</div>"
    assert html_text.main_text(page) == f"Title\n{long}\nShort.\n{long}\nEnd."
    poor = "zug " * 40
    assert poor.strip() in html_text.main_text(f"<p>{long}</p><p>{poor}</p><p>{long}</p>") and poor.strip() not in html_text.main_text(f"<p>{poor}</p><ul>{links}</ul>")


def test_page_rows(spark):
    rows = [(1, "u", None, "x"), (1, "u", None, "x"), (None, None, "<article><p>a</p></article>", "y"), (3, "v", "", None)]
    found = html_text.extract(spark.createDataFrame(rows, "page_id long, url string, html string, text string")).collect()
    assert sorted((str(r.page_id), r.url, r.text, r.n_chars) for r in found if r.page_id) == [("1", "u", "", 0), ("1", "u", "", 0), ("3", "v", "", 0)]
    assert [(r.url, r.text) for r in found if r.page_id is None] == [(None, "a")]


# --- tokens


@pytest.fixture(scope="module")
def codec():
    return sentencepiece_tokens.Codec(sentencepiece_tokens.model_bytes())


@pytest.fixture(scope="module")
def library():
    import sentencepiece

    return sentencepiece.SentencePieceProcessor(model_file=sentencepiece_tokens.MODEL_FILE)


def test_token_parity(spark, small, codec, library):
    texts = [r.text for r in spark.read.parquet(f"{small}/documents.parquet").collect()] + [" " * n for n in range(80)] + ["x" + " " * n + "the" for n in range(40)]
    rnd = random.Random(1)
    bits = ["a", "b", "the", " ", "  ", "▁", "\n", "é", "日", "\x00", "<s>", "<0x0A>", "      ", "in", "\t", "😀", "￿"]
    texts += ["".join(rnd.choice(bits) for _ in range(rnd.randint(0, 30))) for _ in range(3000)]
    ids = codec.encode(texts)
    assert [x.tolist() for x in ids] == library.encode(texts)
    plain = [t.replace("▁", " ") for t in texts]
    assert codec.decode(ids) == plain and all(codec.faithful(texts, ids))
    assert codec.faithful(["a"], codec.encode(["b"])) == [False]


def test_round_trip_runs_the_decoder(codec, monkeypatch):
    texts = ["a b", None, "", "  x", "é▁日", "line\n"]
    ids = codec.encode(texts)
    assert codec.round_trips(texts, ids) == codec.faithful(texts, ids) == [True] * 6
    monkeypatch.setattr(codec, "decode", lambda ids: ["other"] * len(ids))
    assert not any(codec.round_trips(texts, ids))


def test_decoding_in_parts(codec, monkeypatch):
    rnd = random.Random(2)
    bits = ["a", "the", " ", "  ", "\n", "é", "日", "😀", "\x00", " of"]
    texts = ["".join(rnd.choice(bits) for _ in range(rnd.randint(0, 60))) for _ in range(1000)]
    ids = codec.encode(texts)
    monkeypatch.setattr(sentencepiece_tokens, "BATCH_TOKENS", 7)
    monkeypatch.setattr(sentencepiece_tokens, "BATCH_CHARS", 40)
    assert codec.decode(ids) == texts
    assert [x.tolist() for x in codec.encode(texts)] == [x.tolist() for x in ids]


def test_long_text_in_segments(codec, library):
    text = "the cat  sat on a mat " * 60_000
    assert codec.encode([text])[0].tolist() == library.encode(text)


def test_tokens_odd_cases(odd, no_docs):
    rows = sentencepiece_tokens.tokenize(odd, threads=2)
    found = {r.doc_id: r for r in rows.collect()}
    assert found[1].n_tokens == 0 and found[2].ids == [] and all(r.round_trip for r in found.values())
    back = {r.doc_id: r.text for r in sentencepiece_tokens.detokenize(rows).collect()}
    assert back[7] == "the same text of two rows" and back[1] == ""
    assert sentencepiece_tokens.tokenize(no_docs).count() == 0


def test_refused_models():
    def field(n, data):
        return bytes([n << 3 | 2, len(data)]) + data

    piece = field(1, field(1, b"a b".replace(b" ", "▁".encode())))
    trainer = field(2, bytes([3 << 3, 2, 35 << 3 & 0x7F | 0x80, 35 << 3 >> 7, 1]))
    with pytest.raises(ValueError, match="across a space"):
        sentencepiece_tokens.parse(piece + trainer)


def test_pieces_keep_every_row():
    import pyarrow as pa

    from nearstring.llm._common import pieces

    texts = ["a" * n for n in (3, 0, 9, 1, 1, 30, 2)] + [None, "b"]
    batch = pa.RecordBatch.from_arrays([pa.array(range(9)), pa.array(texts, pa.string())], names=["i", "t"])
    cut = list(pieces(iter([batch, batch.slice(0, 0)]), 1, 10))
    assert [x for b in cut for x in b.column(0).to_pylist()] == list(range(9))
    assert all(b.num_rows == 1 or sum(len(t or "") for t in b.column(1).to_pylist()) <= 10 for b in cut)
