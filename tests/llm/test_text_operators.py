"""PII, style tree, toxicity, templates, BPE: small cases against plain rules."""

import hashlib
import math
import random
import re
import struct
import time

import numpy as np
import pytest
from pyspark.sql import functions as F

from uniqwin.llm import bpe, pii, style_tree, templates, toxicity

DOCS = "doc_id long, text string"


# ---- personal data ----


@pytest.mark.parametrize(
    ("text", "kind", "found"),
    [
        ("write to john.doe [at] mail (dot) example.com now", "email", "john.doe [at] mail (dot) example.com"),
        ("jоhn@exаmple.com x", "email", "jоhn@exаmple.com"),
        ("john at example dot com please", "email", "john at example dot com"),
        ("a&#64;b&#46;com", "email", "a&#64;b&#46;com"),
        ("call plus four nine one seven two five five five one two three four", "phone", "plus four nine one seven two five five five one two three four"),
        ("+1 (2O6) 555-l234 ok", "phone", "+1 (2O6) 555-l234"),
        ("ip one nine two dot one six eight dot one dot two five", "ip", "one nine two dot one six eight dot one dot two five"),
        ("192[.]168[.]1[.]5", "ip", "192[.]168[.]1[.]5"),
        ("４１１１ 1111 1111 1111", "card", "４１１１ 1111 1111 1111"),
        ("x 4111 1111 1111 one one one one", "card", "4111 1111 1111 one one one one"),
        ("zero​width@ex​ample.org", "email", "zero​width@ex​ample.org"),
        ("mail me at jane dot doe at mail dot example dot org", "email", "jane dot doe at mail dot example dot org"),
        ("please write to jane at example.com today", "email", "jane at example.com"),
        ("j.doe at mail.example.com. More", "email", "j.doe at mail.example.com"),
        ("one   [at]   two   [dot]   com", "email", "one   [at]   two   [dot]   com"),
    ],
)
def test_disguised_identifiers(text, kind, found):
    base = pii.find(text)
    assert [text[a:b] for a, b in pii.added(text, base)[kind]] == [found]


@pytest.mark.parametrize("text", ["Look at the sky. It is dot and at", "One two three, and then four five.", "été où l'œil à la fenêtre", "see section 4.2.1 at page 7.", "", "un deux ou trois", "Meet at example.com tomorrow", "one" + " " * 200 + "x"])
def test_plain_text_has_no_spans(text):
    base = pii.find(text)
    assert not any(base.values()) and not any(pii.added(text, base).values())


@pytest.mark.parametrize("piece", ["1", " ", ".", "a.", "1.", "(", "+", "@", "a@", "[", "one ", "a at ", "a dot ", "x at b dot c ", "l1", "+1 ", "\t\n", "&#", "1 dot ", "double "])
def test_long_runs_take_linear_time(piece):
    began = time.perf_counter()
    for text in (piece * (300_000 // len(piece)), "one " + piece * (300_000 // len(piece)) + "x", ("0 " + piece * 50 + "x ") * (300_000 // (50 * len(piece)))):
        pii.added(text, pii.find(text))
    assert time.perf_counter() - began < 30


def test_base_spans_of_random_strings():
    rng = random.Random(5)
    for _ in range(4000):
        text = "".join(rng.choice("12.. @a+-(){") for _ in range(rng.randint(0, 40)))
        found = pii.find(text)
        assert found["email"] == [m.span() for m in re.finditer(r"[A-Za-z0-9._%+-]+@[A-Za-z0-9-]+(\.[A-Za-z0-9-]+)+", text)]
        assert found["ip"] == [m.span() for m in re.finditer(r"[0-9]+(\.[0-9]+)(\.[0-9]+)(\.[0-9]+)", text) if all(int(p) <= 255 for p in m[0].split("."))]
        pii.added(text, found)


def test_base_spans_follow_the_patterns(spark):
    texts = ["a@b.c@d.e f@g", "x.y+z@mail-1.example.co.uk, (a@b.c)", "1.2.3.4.5 999.1.1.1 1.2.3.256 01.002.3.4", "4111 1111 1111 1111 and 4111-1111-1111-1112 12345678901234567890", "+1 (206) 555-0100. +12 +123456789012345678", "é a@b.c 😀 +44 20 7946 0958", None, ""]
    docs = spark.createDataFrame(list(enumerate(texts)), DOCS).withColumn("spans", F.lit("other"))
    got = {r["doc_id"]: r for r in pii.personal_data(docs).collect()}
    digits = lambda s: re.sub("[^0-9]", "", s)
    for i, text in enumerate(texts):
        text = text or ""
        spans = [(m.start(), 0, m.end()) for m in re.finditer(r"[A-Za-z0-9._%+-]+@[A-Za-z0-9-]+(\.[A-Za-z0-9-]+)+", text)]
        spans += [(m.start(), 1, m.end()) for m in re.finditer(r"[0-9]+(\.[0-9]+)(\.[0-9]+)(\.[0-9]+)", text) if all(int(p) <= 255 for p in m[0].split("."))]
        for m in re.finditer(r"[0-9]([\x20-]?[0-9])+", text):
            d = [int(c) for c in digits(m[0])][::-1]
            if 14 <= len(d) <= 19 and (sum(d[::2]) + sum(sum(divmod(2 * x, 10)) for x in d[1::2])) % 10 == 0:
                spans.append((m.start(), 2, m.end()))
        spans += [(m.start(), 3, m.end()) for m in re.finditer(r"\+[0-9][\x20().0-9-]+[0-9]", text) if 10 <= len(digits(m[0])) <= 15]
        joined = ",".join(f"{pii.KINDS[k]}:{a}:{b}" for a, k, b in sorted(spans))
        assert got[i]["base_sha256"] == hashlib.sha256(joined.encode()).hexdigest(), text
        assert got[i]["spans"] == joined
        assert [got[i][f"n_{k}"] for k in pii.KINDS] == [sum(s[1] == j for s in spans) for j in range(4)]


# ---- main text ----

PAGE = (
    "<!DOCTYPE html><html><head><title>T</title><style>p{}</style><script>var t='</p>';</script></head><body><header>Site</header><nav><ul><li><a href=x>Menu {i}</a></li></ul></nav>"
    '<div class="cookie-notice">We use cookies</div><!-- <p>no</p> --><article><h1>Head &amp; {i}</h1><p>First  part\n{i}<br>more<p>Second <b>bold</b> {i}</p><aside>side</aside><form><p>f</p></form></article>'
    '<div class="comments"><p>Reader {i}</p></div><footer>&copy; site</footer></body></html>'
)


def test_main_text_of_articles(spark):
    rows = [(i, f"https://a.example/{i}", PAGE.replace("{i}", str(i))) for i in range(6)]
    rows += [(6, "https://b.example/", None), (7, None, ""), (8, "https://b.example/x", "<p>only"), (0, "https://a.example/0", PAGE.replace("{i}", "0"))]
    pages = spark.createDataFrame(rows, "page_id long, url string, html string").withColumn("text", F.lit(1))
    got = style_tree.main_text(pages).collect()
    assert len(got) == len(rows)
    text = {r["page_id"]: r["text"] for r in got}
    assert text[3] == "Head & 3\nFirst part 3 more\nSecond bold 3"
    assert (text[6], text[7], text[8]) == ("", "", "only")
    assert all(r["n_chars"] == len(r["text"]) for r in got)
    assert style_tree.main_text(pages.limit(0)).count() == 0


def test_class_names_in_context():
    text = lambda html: style_tree.page_text(html, "", frozenset())
    page = '<header class="site-header">S</header><div class="content has-sidebar"><article class="post category-social"><div class="entry-header"><h1>T</h1></div><p>a</p><div class="ad-box">x</div></article></div><section id="comments"><article class="comment"><p>c</p></article></section>'
    assert text(page) == "T\na"
    assert text('<div class="page-header">S</div><div class="text"><p>b</p></div>') == "b"


@pytest.mark.parametrize(
    ("tag", "text"),
    [
        ('style="overflow:hidden"', "a\nb"),
        ('href="/a/hidden-valley"', "a\nb"),
        ("title='The hidden cost' data-role=\"menu\" aria-label='class=\"sidebar\"'", "a\nb"),
        ('class="text" class="sidebar"', "a\nb"),
        ('id="sidebar" width="300"', "b"),
        ('class="x" HIDDEN', "b"),
        ("data-x=1 role=navigation", "b"),
        ('aria-hidden = "true"', "b"),
    ],
)
def test_attributes_are_whole_pairs(tag, text):
    assert style_tree.page_text(f"<body><div {tag}><p>a</p></div><div><p>b</p></div></body>", "", frozenset()) == text


def test_shared_branches_go_without_an_article(spark, monkeypatch):
    html = '<body><div class="top">Same everywhere</div><div class="text"><p>Own words of page {i}</p></div><div class="bottom">Same below</div></body>'
    pages = spark.createDataFrame([(i, "http://h.example/", html.replace("{i}", str(i))) for i in range(8)], "page_id long, url string, html string")
    want = {i: f"Own words of page {i}" for i in range(8)}
    assert {r["page_id"]: r["text"] for r in style_tree.main_text(pages).collect()} == want
    monkeypatch.setattr(style_tree, "SMALL_TREE", 0)  # the way for trees that are too large to hand out
    assert {r["page_id"]: r["text"] for r in style_tree.main_text(pages).collect()} == want


def test_importance_and_removal_equal_brute_force(spark):
    rng = random.Random(12)
    shared = [f"shared line {i}" for i in range(6)]
    rows = []
    for i in range(60):
        site, own = f"h{i % 3}.example", lambda: "own " + "".join(rng.choice("abcdefgh") for _ in range(12))
        box = shared[0] if rng.random() < 0.9 else own()
        inner = "".join(f"<p>{own()}</p>" for _ in range(rng.randint(1, 4))) + f'<div class="zz">{box}</div><p>{rng.choice(shared[2:4])}</p>'
        body = f"<article><h1>{own()}</h1>{inner}</article>" if i % 2 else f'<div class="body">{inner}</div>'
        rows.append((i, f"https://{site}/{i}", f'<body><div class="t{i % 2}">{rng.choice(shared[:5])}</div>{body}<div class="q">{shared[5]}</div><div class="ad">{own()}</div></body>'))
    pages = spark.createDataFrame(rows, "page_id long, url string, html string")
    contents, shapes, on = {}, {}, {}
    parsed = {i: (style_tree.host(url), *style_tree.parse(html)) for i, url, html in rows}
    for i, (site, blocks, kinds) in parsed.items():
        for node, feature, kind in {(b.node(site), b.text, 0) for b in blocks} | {(style_tree.key(site, path), shape, 1) for path, shape in kinds}:
            (shapes if kind else contents).setdefault(node, {}).setdefault(feature, set()).add(i)
            on.setdefault(node, set()).add(i)
    want = {}
    for node, seen in on.items():
        m, parts = len(seen), []
        for features in (contents.get(node), shapes.get(node)):
            counts = [len(f) for f in (features or {}).values()]
            parts.append(1 - sum(n * math.log(n) for n in counts) / sum(counts) / math.log(m) if m > 1 and counts else (1.0 if m == 1 else 0.0))
        want[node] = style_tree.CONTENT * parts[0] + (1 - style_tree.CONTENT) * parts[1] if node in contents else parts[1]
    got = {r["node"]: r["importance"] for r in style_tree.importance(style_tree.style_counts(pages)).collect()}
    assert got == pytest.approx(want)
    low = {n for n, v in want.items() if v < style_tree.LOW and len(on[n]) >= style_tree.LEAST_PAGES}
    rows = {r["page_id"]: r for r in style_tree.main_text(pages).collect()}
    for i, (site, blocks, _) in parsed.items():
        inside = any(b.main for b in blocks)
        left = [b for b in blocks if not (b.node(site) in low and (not b.main or "zz" in b.path)) and "ad" not in b.path.split(".") and (b.main or not inside)]
        assert rows[i]["text"] == "\n".join(b.text for b in left)
        assert rows[i]["n_blocks"] == len(blocks)
    boxes = [b for site, blocks, _ in parsed.values() for b in blocks if b.main and b.styled and b.node(site) in low]
    assert boxes and not any(b.noise for b in boxes)  # of unknown class, inside of articles
    assert not any("shared line 5" in r["text"] for r in rows.values())


def test_odd_pages_take_linear_time():
    odd = ["<a " + '"' * 10_001, "<a " * 340_000, "<!-" * 340_000, "<script " * 100_000, "<script>" + "</script" * 100_000, "<b>" * 100_000 + "</i>" * 100_000 + "<hr>" * 100_000]
    odd += ["<x><div>" + "<b>" * 100_000 + "</x>" * 100_000, "<div>" * 100_000, "<a " + "x= " * 200_000, "<table>" + "<tr><td>a<th>b" * 30_000, "<!--" * 100_000]
    began = time.perf_counter()
    for page in odd:
        style_tree.sifted(page, "", frozenset())
    assert time.perf_counter() - began < 60


def test_importance_is_entropy_based(spark):
    html = "<body><div class=a>same</div><div class=b>own {i}</div></body>"
    pages = spark.createDataFrame([(i, "http://h.example/", html.replace("{i}", str(i))) for i in range(4)], "page_id long, url string, html string")
    nodes = {r["node"]: r["importance"] for r in style_tree.importance(style_tree.style_counts(pages)).collect()}
    low, high = nodes[style_tree.key("h.example", "/body./div.a")], nodes[style_tree.key("h.example", "/body./div.b")]
    assert low == pytest.approx(0.0) and high == pytest.approx(style_tree.CONTENT)


# ---- toxicity ----


def toxic_tables(spark, n=400):
    rng = np.random.default_rng(4)
    clean = [f"word{k}" for k in range(60)]
    bad = ["idiot", "moron", "scum"]
    docs, labels = [], []
    for i in range(n):
        words = list(rng.choice(clean, 40))
        toxic = i % 5 == 0
        if toxic:
            for _ in range(1 + i % 4):
                words[int(rng.integers(0, 40))] = bad[int(rng.integers(0, 3))]
        docs.append((i, " ".join(words)))
        if i % 2 == 0:
            labels.append((i, int(toxic)))
    return spark.createDataFrame(docs, DOCS), spark.createDataFrame(labels, "doc_id long, toxic int")


def test_severity_separates_held_out_rows(spark):
    docs, labels = toxic_tables(spark)
    model = toxicity.train(docs, labels)
    assert (np.diff(model.thresholds) >= 0).all()
    got = {r["doc_id"]: r for r in toxicity.grade(docs, model).collect()}
    held_out = [i for i in got if i % 2]
    assert np.mean([got[i]["toxic"] == (i % 5 == 0) for i in held_out]) > 0.98
    assert all(got[i]["expected_severity"] > got[j]["expected_severity"] for i in (5, 15) for j in (1, 3))
    kept = toxicity.drop_toxic(docs.withColumn("toxic", F.lit("x")), model)
    assert kept.columns == ["doc_id", "text", "toxic"]
    assert {r["doc_id"] for r in kept.collect()} == {i for i, r in got.items() if not r["toxic"]}


def test_severity_of_odd_rows(spark):
    docs, labels = toxic_tables(spark, 100)
    model = toxicity.train(docs, labels)
    odd = spark.createDataFrame([(1, None), (2, ""), (3, "moron " * 50_000), (4, "...")], DOCS)
    assert {r["doc_id"]: r["toxic"] for r in toxicity.grade(odd, model).collect()} == {1: False, 2: False, 3: True, 4: False}
    none = toxicity.train(docs, labels.limit(0))
    assert toxicity.grade(docs, none).filter("toxic OR expected_severity > 0.001").count() == 0
    assert toxicity.grade(docs.limit(0), model).count() == 0


def test_ordinal_gradient_descends():
    rng = np.random.default_rng(0)
    x = rng.normal(size=400)
    grades = np.searchsorted([-0.5, 0.5, 1.2], x + rng.logistic(size=400) * 0.1)
    w, theta = toxicity.fit(np.arange(400), np.zeros(400, dtype=int), x, grades, 1)
    assert w[0] > 2 and (np.diff(theta) > 0).all()
    assert np.allclose(theta / w[0], [-0.5, 0.5, 1.2], atol=0.25)


# ---- decontamination ----

ITEM = "A train leaves Berlin at 9 and drives 120 km to Hamburg, then Alice drives 80 km home to Berlin."


@pytest.mark.parametrize(
    ("text", "hit"),
    [
        (f"Before. {ITEM} After it.", True),
        ("Now: A train leaves Munich at 7 and drives 300 miles to Bremen, then Robert drives 45 miles home to Munich. End", True),
        ("Now: A train leaves Munich at 7 and drives 300 miles to Bremen, then Robert drives 45 miles home to Cologne. End", False),  # Berlin became two names
        ("A train leaves the town and drives home to Alice.", False),
        ("", False),
        (None, False),
    ],
)
def test_templates(spark, text, hit):
    docs = spark.createDataFrame([(1, text), (2, "clean words only")], DOCS).withColumn("item_id", F.lit("x"))
    items = spark.createDataFrame([(5, ITEM), (6, None), (7, "")], "item_id long, text string")
    rows = templates.template_matches(docs, items).collect()
    assert [(r["doc_id"], r["item_id"]) for r in rows] == ([(1, 5)] if hit else [])
    assert templates.drop_contaminated(docs, items).count() == (1 if hit else 2)


LONG_ITEM = (
    "A farmer keeps 48 sheep and 12 goats on the hill, sells some of them each spring at the market, buys hay with the money, "
    "and then counts again: in autumn there are 48 sheep left beside the old stone barn."
)
SHORT_ITEM = "the quick brown fox jumps over a lazy dog while seven small birds watch it from some tall tree"
TWICE = "one two three four five six seven eight stop one two three four five six seven eight"
KEPT = "in the morning Alice gave Bob some apples, then Alice asked Bob to bring them home, while Bob told Alice about a boat, and later they met Carol there and saw Carol go home again"


@pytest.mark.parametrize(
    ("item", "text", "hit"),
    [
        (LONG_ITEM, LONG_ITEM.replace("48 sheep left", "31 sheep left"), True),  # one of two equal numbers
        (LONG_ITEM, LONG_ITEM.replace("keeps 48", "keeps 31"), True),
        (SHORT_ITEM, SHORT_ITEM.replace("dog while", "dog just while"), True),  # two diagonals
        (SHORT_ITEM, SHORT_ITEM.replace("while ", ""), True),
        (SHORT_ITEM, "the quick brown fox jumps over a lazy cat", False),
        (TWICE, "one two three four five six seven eight", False),  # eight tokens, not twice eight
        (KEPT, KEPT.replace("Alice", "Dora").replace("Bob", "Emil").replace("saw Carol", "saw Frida"), True),
        (ITEM, "A train leaves Munich at 7 and drives 300 miles to Bremen, and then Robert drives 45 miles home to Cologne.", False),
        (KEPT, KEPT.replace("Alice", "Dora") + ". " + KEPT.replace("Alice", "Gerda"), True),  # two assignments
    ],
)
def test_templates_with_changed_inserted_and_deleted_words(item, text, hit):
    index = templates.Index([(5, item)])
    raw = text.encode()
    rows = [r for r in index.matches(np.frombuffer(raw, dtype=np.uint8), np.array([0, len(raw)])) if r[2] >= min(templates.COVER, r[3])]
    assert bool(rows) == hit


def test_benchmark_blocks_and_empty_tables(spark):
    words = "alpha beta gamma delta epsilon zeta eta theta iota kappa lambda mu nu xi".split()
    items = spark.createDataFrame([(i, " ".join(words[i % 7 :] + [f"tail{chr(97 + i)}"] * 3)) for i in range(9)], "item_id long, text string")
    docs = spark.createDataFrame([(i, "x " + " ".join(words[i % 7 :] + [f"tail{chr(97 + i)}"] * 3)) for i in range(9)], DOCS)
    one = sorted(map(tuple, templates.template_matches(docs, items).collect()))
    assert one == sorted(map(tuple, templates.template_matches(docs, items, block=40).collect())) and len(one) >= 9
    assert templates.drop_contaminated(docs, items, block=40).count() == 0
    assert templates.template_matches(docs, items.limit(0)).count() == 0 == templates.template_matches(docs.limit(0), items).count()


# ---- BPE ----

ODD = ["", "It's I'M don't", "ΑΣ ΣΑΣ", "İstanbul ıI", "a\x1cb c\x85d e", "<|endoftext|>hello<|startoftext|> x<|endo", "é é ẛ̣", "日本語 12345 ½ ²", "😀😀 a😀b", "​zero﻿w", "'s 's's", "a" * 3000, "ABC'Dxx'LL", "ﬁ Ǆ ǅ ẞ ß", "\x00\x01\x7f", "banana bananana abababab"]


def test_ids_and_decoding_equal_the_library(spark):
    from tokenizers import Tokenizer

    library = Tokenizer.from_file(bpe.vocabulary_path())
    docs = spark.createDataFrame([*enumerate(ODD), (99, None)], DOCS).withColumn("ids", F.lit(1))
    for r in bpe.encode_documents(docs).collect():
        e = library.encode(ODD[r["doc_id"]] if r["doc_id"] < 99 else "", add_special_tokens=False)
        assert list(struct.unpack(f"<{r['n_tokens']}I", r["ids"])) == e.ids
        assert r["decoded"] == library.decode(e.ids, skip_special_tokens=False)
        assert r["ids_sha256"] == hashlib.sha256(r["ids"]).hexdigest() and r["decoded_sha256"] == hashlib.sha256(r["decoded"].encode()).hexdigest()


def test_a_full_table_of_words_changes_nothing():
    small, large = bpe.Bpe(bpe.vocabulary_path(), keep=600), bpe.Bpe(bpe.vocabulary_path())
    text = "the cat, the dog. other words' that fill it, the cat " * 3
    assert small.encode(text) == large.encode(text)


def test_merge_order():
    ranks = {("a", "b"): 0, ("b", "c"): 1, ("ab", "c"): 2, ("c", "c"): 3}
    assert bpe.merge_word(list("abcc"), ranks) == ["abc", "c"]
    assert bpe.merge_word(list("bcc"), ranks) == ["bc", "c"]
    assert bpe.merge_word(["x"], ranks) == ["x"]
