"""The operators against brute force, exact round trips and held-out accuracy, and their edge cases."""

import hashlib
import re
import time
import tracemalloc
import unicodedata
import zlib
from collections import Counter

import numpy as np
from slicewise import _tokenizer_assets
import pyarrow as pa
import pytest
from pyspark.sql import functions as F
from tokenizers import Tokenizer

from slicewise.llm import entry, html, langid, licenses, neardup, packing, quality, token_counts, topk, toxicity, word_bpe
from slicewise.llm.common import WordLists, table
from slicewise.llm.entry import BYTE_BPE, WORD_BPE

SF = "/root/testdata/sf0.001"
BIG = "/root/testdata/sf0.01"
DOC = "doc_id long, text string, lang string, source string, n_chars long"
WORD = re.compile(r"[^\x20\x09-\x0D]+")
ODD = [(1, None), (2, ""), (3, " \n\t "), (4, "a"), (5, "Ünï <|endoftext|> it's 42 naïvé é x y  z İSTANBUL ΣΑΣ 🙂🙂"), (6, "a\r\nb\x0bc\x0cd"), (6, "a\r\nb\x0bc\x0cd"), (7, "long " * 30_000), (8, "x" * 50_000), (None, "no key at all here")]


@pytest.fixture(scope="module")
def odd(spark):
    """Odd texts, repeated rows, a null key, extra columns whose names clash with results."""
    return spark.createDataFrame([(i, t, None, None, None, 7, "x", 1.0, 0) for i, t in ODD], DOC + ", n_words int, ids string, score double, length int")


@pytest.fixture(scope="module")
def nothing(spark):
    return spark.createDataFrame([], DOC)


def rows(df):
    return [tuple(r) for r in df.collect()]


def brute_shingles(text):
    w = WORD.findall((text or "").translate({c: c + 32 for c in range(65, 91)}))
    return {tuple(w[i : i + 5]) for i in range(max(1, len(w) - 4))} if w else set()


def brute_components(texts, threshold=75):
    ids, sets = list(texts), [brute_shingles(t) for t in texts.values()]
    comp = {i: i for i in ids}

    def find(x):
        while comp[x] != x:
            x = comp[x]
        return x

    for a in range(len(ids)):
        for b in range(a):
            k = len(sets[a] & sets[b])
            if sets[a] and sets[b] and 100 * k >= threshold * len(sets[a] | sets[b]):
                x, y = find(ids[a]), find(ids[b])
                comp[max(x, y)] = min(x, y)
    return {i: (len(s), find(i)) for i, s in zip(ids, sets)}


# license scan


def test_license_scan_finds_planted_notices_and_edge_cases(spark, odd, nothing):
    body = " ".join(f"w{i}" for i in range(200))
    docs = [(i, f"{' '.join(body.split()[:i])} {notice} {body}") for i, (_, notice) in enumerate(licenses.TEMPLATES)] + [(90, body), (91, "Released under"), (92, None)]
    got = {(r[0], r[1]) for r in rows(licenses.scan(spark.createDataFrame(docs, "doc_id long, text string"), licenses.template_table(spark)))}
    assert {(i, n) for i, (n, _) in enumerate(licenses.TEMPLATES)} <= got and not {d for d, _ in got} & {90, 91, 92}
    assert rows(licenses.scan(odd, licenses.template_table(spark))) == rows(licenses.scan(nothing, licenses.template_table(spark))) == []
    one = licenses.scan(spark.createDataFrame([(1, "Mit License")] * 2, "doc_id long, text string"), licenses.template_table(spark, [("two-words", "MIT license")]))
    assert rows(one) == [(1, "two-words", 1, 1)]


def brute_licenses(text, templates, share=licenses.SHARE):
    grams = lambda t: {tuple(w[i : i + 3]) for w in [WORD.findall(t.lower())] for i in range(max(1, len(w) - 2)) if w}
    own = grams(text or "")
    return {(n, len(own & grams(t)), len(grams(t))) for n, t in templates if grams(t) and 100 * len(own & grams(t)) >= share * len(grams(t))}


@pytest.mark.parametrize("batch", [licenses.BATCH, 40])
def test_license_scan_equals_brute_force_on_edited_and_scattered_quotes(spark, monkeypatch, batch):
    """Words changed, passages moved apart, templates of one window beside all sorts of neighbours; small batches of templates."""
    monkeypatch.setattr(licenses, "BATCH", batch)
    g = np.random.default_rng(8)
    templates = [*licenses.TEMPLATES, ("one", "just one"), ("nothing", " ")]
    texts = []
    for _, notice in licenses.TEMPLATES:
        w = notice.split()
        for _ in range(30):
            kept = [x if g.random() > 0.04 else f"e{g.integers(99)}" for x in w]
            at = int(g.integers(0, len(kept)))
            far = [f"n{g.integers(10**6)}" for _ in range(int(g.integers(0, 30)))]
            texts.append(" ".join([f"a{g.integers(10**6)}", *kept[: at + 2 * int(g.integers(0, 2))], *far, *kept[at:], f"b{g.integers(10**6)}"]))
    docs = spark.createDataFrame(list(enumerate(texts)), "doc_id long, text string")
    want = {(i, *m) for i, t in enumerate(texts) for m in brute_licenses(t, templates)}
    assert set(rows(licenses.scan(docs, licenses.template_table(spark, templates)))) == want and len(want) > 150
    assert rows(licenses.scan(docs, licenses.template_table(spark, [("nothing", " ")]))) == []


# main text of pages


def test_main_text_keeps_the_article_alone():
    page = """<!DOCTYPE html><html><head><title>No</title><style>p{}</style><script>var t="</p>";</script></head><body>
    <header><h2>Site</h2></header><nav><ul><li><a href="/x">menu</a></li></ul></nav><!-- ad --><div class="ad">Buy now and buy a lot of it.</div>
    <article><h1>A &amp; B</h1><p><b>First   line.<br><p>Second&nbsp;&lt;one&gt;</p><div class="cookie-notice">We use cookies</div><p>Third.</p><form><input name=q>search</form>
    <section id="comments"><p>I read it first!</p></section></article><aside>see also</aside><footer>&copy; x</footer>"""
    assert html.main_text(page) == "A & B\nFirst line.\nSecond <one>\nThird."


def test_main_text_without_an_article_element_and_broken_markup():
    long = "words of the story that go on for a while, " * 5
    page = f"<body><div id=menu><p>Home</p></div><div><p>{long}<p>{long}</div><div class=sidebar>{long}</div>"
    assert html.main_text(page).split("\n") == [long.strip()] * 2
    assert [html.main_text(p) for p in (None, "", "<p>", "<script>never ends", "<!-- never ends", "plain < text &amp; more")] == ["", "", "", "", "", "plain < text & more"]
    assert html.main_text("<nav><p>menu<article><p>text</article>") in ("", "text")


def test_main_text_outside_the_article_element():
    long, remark = "words of the story that go on for a while, " * 9, "I read it first and liked it."
    body = f"<div id=story><p>{long}</p><p>{long}</p></div>"
    for mark in ("<article>", "<article class=comment>", "<main>"):
        end = mark.split()[0].rstrip(">").replace("<", "</") + ">"
        for page in (f"<body>{mark}<p>{remark}</p>{end}{body}</body>", f"<body>{body}{mark}<p>{remark}</p>{end}</body>"):
            assert html.main_text(page).split("\n") == [long.strip()] * 2
    page = f"<article class='post comments-open'><h1>Head</h1><p>{long}</p><article class=comment><p>{remark}</p></article></article>"
    assert html.main_text(page).split("\n")[:2] == ["Head", long.strip()]
    assert html.main_text(page.replace(" class='post comments-open'", "")).split("\n") == ["Head", long.strip()]
    assert html.main_text(f"<div><p>{remark}</p></div><main><p>{long}</p><aside>x</aside><p>End.</p></main>").split("\n") == [long.strip(), "End."]


def test_main_text_around_removed_elements_and_in_sections():
    long = "words of the story that go on for a while, " * 9
    for out in ("<script>var a;</script>", "<style>p{}</style>", "<div class=ad>Buy.</div>", "<form><input>Find</form>", "<aside>See.</aside>"):
        assert html.main_text(f"<body><div><p>{long}</p>{out}<p>Short end.</p></div></body>").split("\n") == [long.strip(), "Short end."]
        assert html.main_text(f"<div><div><p>{long}</p></div>{out}<div><p>One.</p><p>Two.</p></div>{out}<p>Three.</p></div>").split("\n") == [long.strip(), "One.", "Two.", "Three."]
    assert html.main_text(f"<div><section><h2>A</h2><p>{long}</p></section><section><h2>B</h2><p>Short.</p></section></div>").split("\n") == ["A", long.strip(), "B", "Short."]
    assert html.main_text(f"<div><p>A slogan.</p><p>And more.</p></div><div class=ad>x</div><div><p>{long}</p><p>{long}</p></div>").split("\n") == [long.strip()] * 2


def test_main_text_of_odd_markup_in_time():
    assert html.main_text("\u0130" * 40 + "<p>a</p><script>x</script><p>after the script</p>").split("\n")[-1] == "after the script"
    assert html.main_text("<body><article class='social-security-notice-article'><p>It stays.</p></article></body>") == "It stays."
    assert html.main_text("<div class='social-security-notice-article'><p>It stays.</p></div><div class='cookie-notice'>It goes.</div><div class='related-content'>So does it.</div>") == "It stays."
    assert html.main_text("<p title='a > b'>One.</p><p title=\"x>Two.</p>") == "One.\nTwo."
    start = time.perf_counter()
    for page in ("<p a='" * 40_000, "<p a='\">" * 100_000, "<a" * 200_000, "<div>x" * 50_000, "<div>" * 50_000 + "</main>" * 50_000, "<nav>" + "<div>" * 50_000 + "</b>" * 50_000, "<svg>" * 50_000, "<!--" * 50_000, "<p class=" * 50_000 + ">"):
        html.main_text(page)
    assert time.perf_counter() - start < 30


def test_texts_pass_columns_of_clashing_names(spark):
    docs = spark.createDataFrame([(1, "some text here", "mine", "own", 5, "<p>x y</p>")], "doc_id long, text string, _text string, _html string, _TEXT_ int, html string")
    assert rows(html.extract(docs.drop("text")))[0] == (1, "mine", "own", 5, "x y")
    assert rows(langid.predict(docs, langid.fit(docs.withColumn("lang", F.lit(None).cast("string")))))[0][:6] == tuple(docs.first())
    assert rows(toxicity.score(docs, {"w": np.zeros(toxicity.BUCKETS, np.float32), "b": 0.0}))[0] == (*docs.first(), 0.5)


def test_main_text_of_the_pages_table(spark):
    pages = table(spark, SF, "pages")
    for page, text in zip(pages.orderBy("page_id").collect(), html.extract(pages).orderBy("page_id").collect()):
        article = re.search(r"<article>(.*)</article>", page["html"], re.S)[1]
        import html as h

        want = [" ".join(h.unescape(re.sub(r"<[^>]*>", " ", x)).split()) for x in re.split(r"</?(?:p|h1)>", article)]
        assert text["text"] == "\n".join(x for x in want if x)
    assert rows(html.extract(spark.createDataFrame([(None, None, None)], "page_id long, url string, html string"))) == [(None, None, "")]
    assert rows(html.extract(spark.createDataFrame([], "page_id long, url string, html string"))) == []


# language


def test_language_of_held_out_rows(spark, odd, nothing):
    docs = table(spark, BIG, "documents")
    found = langid.predict(docs, langid.fit(docs)).where("crc32(cast(doc_id as string)) % 4 = 2 and lang is not null").select("lang", "lang_pred", "score").collect()
    assert len(found) > 100 and sum(r[0] == r[1] for r in found) >= 0.98 * len(found) and all(0 <= r[2] <= 1 for r in found)
    model = langid.fit(docs)
    got = langid.predict(odd, model).select("text", "lang_pred", "score").collect()
    assert len(got) == len(ODD) and all((r[1] == "und") == (not langid.has_letter(r[0])) for r in got)
    assert rows(langid.predict(nothing, model)) == [] and {r["lang_pred"] for r in langid.predict(odd, langid.fit(nothing)).collect()} == {"und"}


def test_language_far_from_all_is_rejected(spark):
    docs = table(spark, BIG, "documents")
    far = spark.createDataFrame([(1, "ЖЩЫ ЭЮЯ " * 50)], "doc_id long, text string")
    assert langid.predict(far, langid.fit(docs)).first()["rejected"]


# top-k


def test_top_k_is_exact(spark):
    g = np.random.default_rng(3)
    x = g.normal(0, 1, (700, 12))
    x[300:400] = x[300]
    data = [(i, [float(v) for v in r]) for i, r in enumerate(x)]
    data += [(1000, None), (1001, [None] * 12), (1002, [float("nan")] * 12), (1003, [float("inf")] * 12), (1004, [1.0]), (None, [1.0] * 12)]
    got = rows(topk.top_k(spark.createDataFrame([(*r, 0) for r in data], "vec_id long, embedding array<double>, score int"), F.col("vec_id") % 50 == 0))
    v = np.floor(1024 * x).astype(np.int64)
    want = []
    for q in range(0, 700, 50):
        s = v @ v[q]
        best = sorted((-int(s[i]), i) for i in range(700) if i != q)[:10]
        want += [(q, k + 1, i, -n) for k, (n, i) in enumerate(best)]
    assert sorted(got) == want


def test_top_k_of_few_or_no_vectors(spark):
    make = lambda d: spark.createDataFrame(d, "vec_id long, embedding array<float>")
    assert rows(topk.top_k(make([]), F.col("vec_id") % 100 == 0)) == [] and rows(topk.top_k(make([(0, [1.0])]), F.col("vec_id") % 100 == 0)) == []
    assert rows(topk.top_k(make([(0, [1.0]), (1, [2.0]), (2, [2.0])]), F.col("vec_id") % 100 == 0)) == [(0, 1, 1, 2097152), (0, 2, 2, 2097152)]


def test_a_longer_vector_leaves_the_others_in(spark):
    df = spark.createDataFrame([(0, [1.0]), (1, [2.0]), (2, [3.0]), (3, [1.0, 1.0]), (100, [1.0, 2.0])], "vec_id long, embedding array<double>")
    assert sorted(rows(topk.top_k(df, F.col("vec_id") % 100 == 0))) == [(0, 1, 2, 3 << 20), (0, 2, 1, 2 << 20), (100, 1, 3, 3 << 20)]
    assert sorted(rows(topk.top_k(df.where("vec_id < 4"), F.col("vec_id") % 100 == 0))) == [(0, 1, 2, 3 << 20), (0, 2, 1, 2 << 20)]


def test_tree_spares_distances():
    g = np.random.default_rng(5)
    x = np.floor(1024 * (g.normal(0, 1, (20, 8))[g.integers(0, 20, 4000)] + g.normal(0, 0.02, (4000, 8)))).astype(np.int64)
    most = float((x.astype(float) ** 2).sum(1).max())
    p = topk._lift(x, most)
    s = topk.Search(topk.build_tree(p, p[0]), np.arange(4000), x, most)
    for q in range(0, 4000, 400):
        want = sorted((-int(v), i) for i, v in enumerate(x @ x[q]) if i != q)[:10]
        assert [(-a, b) for a, b in s.run(q, x[q], 10, float("-inf"))] == want
    assert s.distances < 0.5 * 10 * 4000


# token counts


@pytest.mark.parametrize("rule", token_counts.RULES)
def test_sections_add_up_to_the_document(spark, odd, nothing, rule):
    enc, size = token_counts._encoding(BYTE_BPE, _tokenizer_assets.PATTERN)
    docs = table(spark, SF, "documents").select("doc_id", "text").union(odd.where("doc_id is not null").select(F.col("doc_id") + 10**6, "text")).dropDuplicates()
    got = token_counts.section_counts(docs, BYTE_BPE, _tokenizer_assets.PATTERN, rule=rule).groupBy("doc_id").agg(F.sum("n_tokens"), F.sum("n_bytes")).collect()
    text = {r[0]: r[1] for r in docs.collect() if r[1] is not None}
    assert {r[0]: (r[1], r[2]) for r in got} == {k: (len(enc.encode_ordinary(v)), len(v.encode())) for k, v in text.items()}
    assert rows(token_counts.section_counts(nothing, BYTE_BPE, _tokenizer_assets.PATTERN)) == []


def test_attribution_rules():
    lengths, bounds = np.array([3, 4, 2]), np.array([4, 9])
    assert [token_counts.attribute(lengths, bounds, r).tolist() for r in token_counts.RULES] == [[2, 1], [1, 2], [1, 2]]
    assert token_counts.attribute(np.array([4]), np.array([2, 4]), "majority").tolist() == [1, 0]


@pytest.mark.parametrize("unit", [" ", "\u3000\n", "x", "x  ", "!"])
def test_sections_of_very_long_runs(spark, unit):
    enc, size = token_counts._encoding(BYTE_BPE, _tokenizer_assets.PATTERN)
    for text in (unit * 30_000, "a" + unit * 30_000 + "b'll  c", unit * 12_000 + " " + unit * 30_000):
        assert token_counts.encode_whole(enc, text) == enc.encode_ordinary(text)
    text = "a" + unit * (5_000_000 // len(unit.encode())) + "b"
    got = token_counts.section_counts(spark.createDataFrame([(1, text)], DOC.split(", lang")[0]), BYTE_BPE, _tokenizer_assets.PATTERN)
    n, size = got.agg(F.sum("n_tokens"), F.sum("n_bytes")).first()
    assert size == len(text.encode()) and enc.decode(token_counts.encode_whole(enc, text)) == text and n == len(token_counts.encode_whole(enc, text))


# near-duplicates


def family(seed, n_families=12, size=9):
    g = np.random.default_rng(seed)
    texts, k = {}, 0
    common = [f"c{i}" for i in range(25)]
    for f in range(n_families):
        base = [f"f{f}w{g.integers(0, 10**6)}" for _ in range(60)]
        for _ in range(size):
            w = list(base)
            for _ in range(int(g.integers(0, 5))):
                w[int(g.integers(0, len(w)))] = f"e{g.integers(0, 10**9)}"
            texts[k] = " ".join(w if k % 2 else common + w)
            k += 1
    return texts


@pytest.mark.parametrize("group", [2048, 6, 2])
def test_components_equal_brute_force(spark, group):
    """Small groups force the whole keys and the block rounds."""
    texts = family(1)
    texts |= {200: None, 201: "", 202: "a b", 203: "A B", 204: "a b c", 205: texts[3]}
    df = spark.createDataFrame(list(texts.items()), "doc_id long, text string").repartition(5)
    got = {r[0]: (r[1], r[2]) for r in rows(neardup.classes(df, group=group))}
    assert got == brute_components(texts)


def test_components_of_odd_rows(spark, odd, nothing):
    got = sorted(rows(neardup.classes(odd)), key=str)
    assert len(got) == len(ODD) and (None, 1, None, True) in got and got.count((6, 1, 6, True)) == 2
    assert rows(neardup.classes(nothing)) == [] and rows(neardup.deduplicated(nothing)) == []


def test_components_of_the_documents_table(spark):
    docs = table(spark, SF, "documents")
    texts = {r["doc_id"]: r["text"] for r in docs.collect()}
    got = {r[0]: (r[1], r[2]) for r in rows(neardup.classes(docs))}
    want = brute_components(texts)
    assert got == want and sorted(r["doc_id"] for r in neardup.deduplicated(docs).collect()) == sorted(k for k, v in want.items() if k == v[1])


def test_one_row_stays_of_each_group(spark):
    a, b, c = (" ".join(f"{k}{i}" for i in range(30)) for k in "abc")
    data = [(3, b), (7, a), (7, b), (8, c), (8, c), (8, c + " more"), (9, ""), (9, ""), (None, a), (10, None), (11, a)]
    docs = spark.createDataFrame([(i, t, "x") for i, t in data], "doc_id long, text string, _row string").repartition(3)
    got = sorted(rows(neardup.deduplicated(docs)), key=str)
    near = [r for r in got if r[0] == 8]
    assert len(near) == 1 and near[0][1] in (c, c + " more")
    assert [r for r in got if r[0] != 8] == sorted([(3, b, "x"), (7, a, "x"), (9, "", "x"), (None, a, "x"), (10, None, "x")], key=str)
    once = docs.where("doc_id in (3, 10, 11)").union(spark.createDataFrame([(1, a + " z", "y")], docs.schema))
    assert sorted(rows(neardup.deduplicated(once))) == [(1, a + " z", "y"), (3, b, "x"), (10, None, "x")]


def revisions(n):
    """Each text changes one more word of the one before, so only neighbours link (51 of 61 shingles; 46 of 66 two apart)."""
    w = [f"w{i}" for i in range(60)]
    for r in range(n):
        yield r, " ".join(w)
        w[4 + 7 * r % 52] = f"r{r}"


def test_a_long_chain_of_revisions_is_one_component(spark):
    df = spark.createDataFrame(list(revisions(1000)), "doc_id long, text string")
    assert Counter(r[2] for r in rows(neardup.classes(df))) == {0: 1000}


def test_labels_of_chains_stars_and_rings(spark):
    name = lambda *v: hashlib.md5(repr(v).encode()).digest()
    edges = [("c", i, i + 1) for i in range(1000)] + [("s", 0, i) for i in range(1, 50)] + [("r", i, (i + 1) % 90) for i in range(90)]
    got = dict(rows(neardup.components(spark.createDataFrame([(name(k, a), name(k, b)) for k, a, b in edges], "x binary, y binary"))))
    ends = {(k, v) for k, *e in edges for v in e}
    assert got == {name(*v): min(name(*u) for u in ends if u[0] == v[0]) for v in ends}


# BPE


def test_bpe_equals_the_library(spark, odd, nothing):
    t = Tokenizer.from_file(WORD_BPE)
    t.no_truncation(), t.no_padding()
    docs = table(spark, SF, "documents").select("doc_id", "text").union(odd.select("doc_id", "text"))
    for size, parts in ((word_bpe.BLOCK_WORDS, word_bpe.PARTS), (500, 3)):
        got = word_bpe.decode(word_bpe.encode(docs, WORD_BPE, block_words=size, parts=parts), WORD_BPE).collect()
        want = Counter()
        for r in docs.collect():
            ids = t.encode(r["text"] or "", add_special_tokens=False).ids
            want[(r["doc_id"], tuple(ids), t.decode(ids, skip_special_tokens=False))] += 1
        assert Counter((r[0], tuple(r[1]), r[2]) for r in got) == want
    assert rows(word_bpe.decode(word_bpe.encode(nothing, WORD_BPE), WORD_BPE)) == []
    assert rows(word_bpe.decode(spark.createDataFrame([(1, None), (2, [])], "doc_id long, ids array<int>"), WORD_BPE)) == [(1, None, ""), (2, [], "")]


# packing


def test_pieces_and_their_places(spark, odd, nothing):
    t = Tokenizer.from_file(WORD_BPE)
    t.no_truncation(), t.no_padding()
    docs = table(spark, SF, "documents").select("doc_id", "text").union(odd.select("doc_id", "text"))
    got = packing.pack(packing.token_pieces(docs, WORD_BPE), group_items=40).collect()
    want = Counter()
    for r in docs.collect():
        ids = np.array([*t.encode(r["text"] or "", add_special_tokens=False).ids, 1], "<u4")
        for p, a in enumerate(range(0, len(ids), 4096)):
            want[(r["doc_id"], p, a, len(ids[a : a + 4096]), zlib.crc32(ids[a : a + 4096].tobytes()))] += 1
    assert Counter(tuple(r)[:5] for r in got) == want
    held = {}
    for r in got:
        held.setdefault(r["sequence_id"], []).append((r["offset"], r["length"]))
    for spans in held.values():
        at = 0
        for a, n in sorted(spans):
            assert a == at
            at += n
        assert at <= 4096
    least = -(-sum(r["length"] for r in got) // 4096)
    assert len(held) <= 1.03 * least + 2
    assert rows(packing.pack(packing.token_pieces(nothing, WORD_BPE))) == []


def test_memory_of_words_met_once():
    """Python objects and numpy arrays that 240,000 distinct words take (121 MB with lists of ids for words and letters)."""
    g = np.random.default_rng(9)
    letters = np.array(list("abcdefghijklmnopqrstuvwxyz"))
    texts = [" ".join("".join(w) for w in letters[g.integers(0, 26, (60, 9))]) for _ in range(4000)]
    batch = pa.record_batch([pa.array(range(len(texts))), pa.array(texts)], names=["key", "text"])
    t = Tokenizer.from_file(WORD_BPE)
    t.no_truncation(), t.no_padding()
    n = 0
    tracemalloc.start()
    try:
        for keys, flat, off in packing.encoded_rows(WORD_BPE, 1)(iter([batch])):
            assert len(off) == len(keys) + 1 and off[-1] == len(flat)
            assert flat[: off[1]].tolist() == [*t.encode(texts[n], add_special_tokens=False).ids, 1]
            n += len(keys)
        peak = tracemalloc.get_traced_memory()[1]
    finally:
        tracemalloc.stop()
    assert n == len(texts) and peak < 90e6


def test_words_met_again_and_started_anew():
    """Word lists are the tokenizer's, also where marks, capitals and other letters come in and what was met is forgotten between calls."""
    t = Tokenizer.from_file(WORD_BPE)
    t.no_truncation(), t.no_padding()
    words = ["the", "The,", "the.", "x;", "", "...", "Zürich!?", "naïve", "ÀÉÎ.", "foo1", "Foo1,", "foo1,", "日本語", "Σοφίας", "\ufffd", "a,b", "the,,"]
    for kept in (2, 400_000):
        lists = WordLists(WORD_BPE, kept)
        for part in (words, words[:3], words[::-1], []):
            assert lists(part).to_pylist() == [t.encode(w, add_special_tokens=False).ids for w in part]


def test_pieces_of_odd_white_space_and_broken_characters(spark):
    texts = ["", " ", " a\t\tb\n", "a\x0bb\x0cc\rd", "a\u00a0b\u2003c", "a\x1cb \x1d"]
    docs = spark.createDataFrame(list(enumerate(texts)), "doc_id long, text string")
    broken = spark.range(1).selectExpr("99L AS doc_id", "cast(X'6120FF6220C3' AS string) AS text")
    t = Tokenizer.from_file(WORD_BPE)
    t.no_truncation(), t.no_padding()
    got = {r["doc_id"]: r["ids"] for r in packing.token_pieces(docs.union(broken), WORD_BPE, with_ids=True).collect()}
    for k, text in [*enumerate(texts), (99, "a \ufffdb \ufffd")]:
        assert got[k] == [*t.encode(text, add_special_tokens=False).ids, 1]


def test_best_fit_prefers_the_fullest():
    sizes = np.array([6, 5, 4, 5, 3, 1])
    assert packing.best_fit(sizes, 10).tolist() == [0, 1, 0, 1, 2, 2]


def test_levels_merge_underfull_sequences(spark):
    g = np.random.default_rng(2)
    sizes = g.integers(1, 900, 3000)
    items = spark.createDataFrame([(i, int(n)) for i, n in enumerate(sizes)], "id long, length long")
    got = packing.pack(items, capacity=1000, group_items=512).groupBy("sequence_id").agg(F.sum("length").alias("n"), F.count("*").alias("c")).collect()
    assert sum(r["c"] for r in got) == 3000 and max(r["n"] for r in got) <= 1000 and len(got) <= 1.02 * (packing.best_fit(sizes, 1000).max() + 1)


def test_packing_ends_where_nothing_fits_beside_another(spark):
    items = spark.createDataFrame([(i, 600 + i % 100) for i in range(2000)], "id long, length long")
    got = packing.pack(items, capacity=1000, group_items=64)
    assert got.select("sequence_id").distinct().count() == 2000 and got.where("offset <> 0").count() == 0


# quality


def brute_measures(text):
    text = text or ""
    w = WORD.findall(text)
    lines = [x for x in text.split("\n") if WORD.search(x)]
    windows = Counter(tuple(w[i : i + 8]) for i in range(len(w) - 7))
    inside = set()
    for i in range(len(w) - 7):
        if windows[tuple(w[i : i + 8])] > 1:
            inside |= set(range(i, i + 8))
    return len(w), sum(map(len, w)), sum(c in "#*$%&|<>" for c in text), len(lines) - len(set(lines)), len(inside), len(w) < 20 or 100 * len(inside) > 30 * len(w)


def test_measures_equal_brute_force(spark, odd, nothing):
    docs = table(spark, SF, "documents").select("doc_id", "text").union(odd.select("doc_id", "text")).union(spark.createDataFrame([(900, "a b c d e f g h a b c d e f g h i\nx y\nx y\n \n"), (901, "a " * 15)], "doc_id long, text string"))
    cols = ["n_words", "word_chars", "n_symbols", "n_dup_lines", "n_repeat_words", "base_failed"]
    got = Counter((r["doc_id"], *(r[c] for c in cols)) for r in quality.measures(docs).collect())
    assert got == Counter((r["doc_id"], *brute_measures(r["text"])) for r in docs.collect())
    assert rows(quality.measures(nothing)) == []


def test_decision_list_rejects_junk_and_keeps_clean_rows(spark, nothing):
    docs, labels = table(spark, BIG, "documents"), table(spark, BIG, "labels")
    rules = quality.learn(docs, labels)
    assert rules and all(rules)
    judged = quality.judge(docs, labels).join(labels, "doc_id")
    good, bad = judged.where("quality = 1 and not base_failed"), judged.where("quality = 0")
    assert good.where("kept").count() >= 0.98 * good.count() and bad.where("not kept").count() >= 0.85 * bad.count()
    assert quality.learn(docs, labels.where("quality = 1")) == quality.learn(nothing, labels) == quality.learn(docs, labels.where("false")) == []
    assert quality.judge(nothing, labels).count() == 0 and quality.judge(docs, labels.where("false")).where("kept").count() > 0


# toxicity


def test_toxicity_of_held_out_rows(spark, odd, nothing):
    docs, labels = table(spark, BIG, "documents"), table(spark, BIG, "labels")
    got = toxicity.classify(docs, labels).join(labels, "doc_id").where("held_out").select("toxic", "score", "predicted").collect()
    right = sum(r["toxic"] == r["predicted"] for r in got)
    assert len(got) > 50 and right >= 0.9 * len(got) and all(0 <= r["score"] <= 1 and r["predicted"] == (r["score"] >= 0.3) for r in got)
    model = toxicity.fit(docs, labels)
    assert toxicity.score(odd, model).where("score between 0 and 1").count() == len(ODD) and rows(toxicity.score(nothing, model)) == []
    assert {r["score"] > 0.01 for r in toxicity.score(odd, toxicity.fit(docs, labels.where("false"))).collect()} == {False}
    assert toxicity.score(odd, toxicity.fit(docs, labels.where("toxic = 0"))).where("score > 0.3").count() == 0


# the queries


def texts_of(spark):
    return {r["doc_id"]: r["text"] for r in table(spark, SF, "documents").collect()}


def held_out(key):
    return zlib.crc32(str(key).encode()) % 4 == 2


def test_query_main_text(spark):
    got = entry.op2_html_main_text(spark, SF).collect()
    want = [(p["page_id"], p["url"], html.main_text(p["html"])) for p in table(spark, SF, "pages").collect()]
    assert sorted((r["page_id"], r["url"], r["text"], r["n_chars"]) for r in got) == sorted((*w, len(w[2])) for w in want)


def test_query_language(spark):
    docs = table(spark, SF, "documents")
    got = {r["doc_id"]: r for r in entry.op3_language_id(spark, SF).collect()}
    assert {k: r["held_out"] for k, r in got.items()} == {k: held_out(k) for k in texts_of(spark)}
    # the same centroids by plain numpy
    m = langid.fit(docs)
    for k, t in texts_of(spark).items():
        if not langid.has_letter(t):
            assert (got[k]["lang_pred"], got[k]["score"]) == ("und", 0.0)
            continue
        x = langid.counts(t) * m["idf"]
        cos = m["c"] @ (x / np.linalg.norm(x))
        assert got[k]["lang_pred"] == m["lang"][int(cos.argmax())] and abs(got[k]["score"] - max(0.0, cos.max())) < 1e-5


def test_query_token_counts(spark):
    enc, _ = token_counts._encoding(BYTE_BPE, _tokenizer_assets.PATTERN)
    got = {(r["doc_id"], r["section"]): (r["start_byte"], r["n_bytes"], r["n_tokens"]) for r in entry.op5_token_counts(spark, SF).collect()}
    want = {}
    for k, t in texts_of(spark).items():
        at, lines = 0, []
        for line in re.findall(rb"[^\n]*\n|[^\n]+$", t.encode()) or [b""]:
            lines.append([at, len(line), 0])
            at += len(line)
        at = 0
        for i in enc.encode_ordinary(t):
            next(x for x in reversed(lines) if x[0] <= at)[2] += 1
            at += len(enc.decode_single_token_bytes(i))
        want |= {(k, i): tuple(x) for i, x in enumerate(lines)}
    assert got == want


def test_query_bpe_digests(spark):
    t = Tokenizer.from_file(WORD_BPE)
    t.no_truncation(), t.no_padding()
    sha = lambda x: hashlib.sha256(x.encode()).hexdigest()
    want = {}
    for k, text in texts_of(spark).items():
        ids = t.encode(text or "", add_special_tokens=False).ids
        want[k] = (len(ids), sha(" ".join(map(str, ids))), sha(t.decode(ids, skip_special_tokens=False)))
    assert {r["doc_id"]: (r["n_tokens"], r["ids_sha256"], r["decoded_sha256"]) for r in entry.op7_bpe_round_trip(spark, SF).collect()} == want


def brute_shares(text):
    """The learner's measures of a text in plain Python."""
    n, size, symbols, dups, repeats, _ = brute_measures(text)
    w, lines = WORD.findall(text), [x for x in text.split("\n") if WORD.search(x)]
    upper, marks = sum(unicodedata.category(c) == "Lu" for c in text), sum(c in "!?.,;:" for c in text)
    one = max(n, 1)
    return {"n_words": n, "word_size": 100 * size // one, "symbol_share": 1000 * symbols // one, "dup_line_share": 1000 * dups // max(len(lines), 1), "repeat_share": 1000 * repeats // one, "upper_share": 1000 * upper // max(size, 1), "distinct_share": 1000 * len(set(w)) // one, "mark_share": 1000 * marks // one}


def test_query_quality_rules(spark):
    """All columns, the list's verdict too, against the same list in plain Python."""
    rules = quality.learn(table(spark, BIG, "documents"), table(spark, BIG, "labels"))
    got = {r["doc_id"]: r for r in entry.op8_quality_rules(spark, BIG).collect()}
    texts = {r["doc_id"]: r["text"] or "" for r in table(spark, BIG, "documents").collect()}
    assert rules and set(got) == set(texts)
    for k, t in texts.items():
        r, m = got[k], brute_shares(t)
        assert (r["n_words"], r["word_chars"], r["n_symbols"], r["n_dup_lines"], r["n_repeat_words"], r["base_failed"]) == brute_measures(t)
        met = [i + 1 for i, rule in enumerate(rules) if all((m[c.measure] > c.cut) if c.above else (m[c.measure] <= c.cut) for c in rule)]
        assert r["rule"] == (met[0] if met else 0) and r["kept"] == (not r["base_failed"] and not met)


def test_query_packing(spark):
    got = entry.op9_best_fit_packing(spark, SF).collect()
    t = Tokenizer.from_file(WORD_BPE)
    t.no_truncation(), t.no_padding()
    want, held = set(), {}
    for k, text in texts_of(spark).items():
        ids = np.array([*t.encode(text or "", add_special_tokens=False).ids, 1], "<u4")
        want |= {(k, p, a, len(ids[a : a + 4096]), zlib.crc32(ids[a : a + 4096].tobytes())) for p, a in enumerate(range(0, len(ids), 4096))}
    assert {(r["doc_id"], r["piece"], r["start"], r["length"], r["ids_crc32"]) for r in got} == want and len(got) == len(want)
    for r in got:
        held.setdefault(r["sequence_id"], []).append((r["offset"], r["length"]))
    assert all(a == sum(n for _, n in sorted(s)[:i]) for s in held.values() for i, (a, _) in enumerate(sorted(s)))


def test_query_toxicity(spark):
    m = toxicity.fit(table(spark, SF, "documents"), table(spark, SF, "labels"))
    texts, got = texts_of(spark), entry.op10_toxicity(spark, SF).collect()
    assert {r["doc_id"]: r["held_out"] for r in got} == {k: held_out(k) for k in texts}
    for r in got:
        z = m["w"][sorted(set(toxicity.ngram_buckets(texts[r["doc_id"]]).tolist()))].sum(dtype=np.float64) + m["b"]
        assert abs(r["score"] - 1 / (1 + np.exp(-z))) < 1e-6 and r["predicted"] == (r["score"] >= 0.3)
