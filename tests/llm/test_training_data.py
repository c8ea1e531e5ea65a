"""The ten operators against brute force, exact round trips or held-out accuracy, and their edge cases."""

import hashlib
import itertools
import json
import re
import zlib
from collections import Counter

import numpy as np
import pytest
from pyspark.sql import functions as F

from iterlearn.llm import bpe, decontam, forest, html, langid, queries, quality, sharding, simhash, substring, toxicity
from iterlearn.llm.boost import Isotonic, auc
from iterlearn.llm.common import connected_components

DOCS = "doc_id long, text string, lang string, source string, n_chars long"
WORDS = re.compile(r"[^\x20\x09-\x0D]+")


def docs_of(spark, texts, first=0):
    """Documents with the given texts, extra columns with clashing names among them."""
    rows = [(first + i, t, "en", "s", len(t or ""), "fp", 1, "x") for i, t in enumerate(texts)]
    return spark.createDataFrame(rows, DOCS + ", fp string, least int, spans string")


def brute_components(n, linked):
    root = list(range(n))
    for a, b in linked:
        ra, rb = a, b
        while root[ra] != ra:
            ra = root[ra]
        while root[rb] != rb:
            rb = root[rb]
        root[max(ra, rb)] = min(ra, rb)
    def top(x):
        while root[x] != x:
            x = root[x]
        return x

    return [top(i) for i in range(n)]


def test_components_match_union_find(spark):
    rng = np.random.default_rng(1)
    edges = [(int(a), int(b)) for a, b in rng.integers(0, 400, (330, 2))] + [(i, i + 1) for i in range(1000, 1100)] + [(5000, 5000 + i) for i in range(1, 60)]
    got = {r.node: r.root for r in connected_components(spark.createDataFrame([*edges, (7, 7), (None, 3)], "a long, b long"), "a", "b").collect()}
    want = brute_components(6000, edges)
    touched = {x for e in edges if e[0] != e[1] for x in e}
    assert got == {x: want[x] for x in touched}
    assert connected_components(spark.createDataFrame([], "a long, b long"), "a", "b").count() == 0


# 1 -------------------------------------------------------------------------------------------------


def plain_fingerprint(text, width):
    import xxhash

    w = WORDS.findall("".join(chr(ord(c) + 32) if "A" <= c <= "Z" else c for c in text or ""))
    if not w:
        return 0
    s = [" ".join(w[i : i + width]) for i in range(max(1, len(w) - width + 1))]
    h = [xxhash.xxh64_intdigest(x.encode(), seed=42) for x in s]
    return sum(1 << b for b in range(64) if 2 * sum(x >> b & 1 for x in h) > len(h))


def check_simhash(rows, texts, width=3):
    ids = sorted(texts)
    prints = [plain_fingerprint(texts[i], width) for i in ids]
    linked = [(a, b) for a in range(len(ids)) for b in range(a) if bin(prints[a] ^ prints[b]).count("1") <= 2]
    comp = brute_components(len(ids), linked)
    got = {r.doc_id: (r.fingerprint, r.component_id) for r in rows}
    assert got == {i: (f"{prints[k]:016x}", ids[comp[k]]) for k, i in enumerate(ids)}


def test_simhash_whole_table(spark, sf):
    texts = {r.doc_id: r.text for r in spark.read.parquet(f"{sf}/documents.parquet").collect()}
    check_simhash(queries.op1_simhash(spark, sf).collect(), texts)


def test_simhash_edges_and_crowded_buckets(spark):
    base = [f"word{i} of the long text number {i % 7}" for i in range(40)]
    crowd = [" ".join([*base[:k], "changed", *base[k + 1 :]]) for k in range(40)]
    texts = [None, "", " \t\n", "One", "one", "two words", "a b c", "A B C", "x" * 100_000, *crowd, *crowd[:3]]
    rows = simhash.near_groups(docs_of(spark, texts), bucket=3).collect()
    check_simhash(rows, dict(enumerate(texts)))
    assert simhash.near_groups(docs_of(spark, [])).count() == 0


def test_crowded_buckets_lose_no_link(spark):
    rng = np.random.default_rng(3)
    points = {int(x) for x in rng.integers(-(2**63), 2**63, 60)}
    for p in list(points)[:6]:
        for _ in range(40):
            q = p ^ sum(1 << int(b) for b in rng.choice(62, 3, replace=False))
            points.add(q)
    points = sorted(points)
    df = spark.createDataFrame([(p,) for p in points], "fp long")
    linked = [(a, b) for a in range(len(points)) for b in range(a) if bin((points[a] ^ points[b]) & (2**64 - 1)).count("1") <= 2]
    want = brute_components(len(points), linked)
    for bucket in (2, 1000):
        got = {r.node: r.root for r in connected_components(simhash.near_links(df, bucket), "a", "b").collect()}
        assert [got.get(p, p) for p in points] == [points[w] for w in want]


@pytest.mark.parametrize("bucket", [2, 32])
def test_similar_groups_find_edited_copies(spark, bucket):
    rng = np.random.default_rng(8)
    texts = []
    for g in range(12):
        base = [f"g{g}w{x}" for x in rng.integers(0, 10**6, 200)]
        texts.append(" ".join(base))
        for _ in range(4):
            copy = [*base]
            copy[int(rng.integers(0, 200))] = "edited"
            texts.append(" ".join(copy))
    texts += [None, "", "short", "short", texts[0]]
    got = {r.doc_id: r.component_id for r in simhash.similar_groups(docs_of(spark, texts), bucket=bucket).collect()}
    want, _ = brute_jaccard(texts)
    found = sum(got[k] == k // 5 * 5 for k in range(60))
    assert got == dict(enumerate(want)) and found >= 57
    kept = {r.doc_id for r in simhash.drop_near(docs_of(spark, texts)).collect()}
    assert kept == {k for k, c in enumerate(want) if c == k}


def test_similar_groups_meet_by_simhash(spark):
    """Without the further keys, copies within two SimHash bits still meet: the covering masks find them."""
    rng = np.random.default_rng(28)
    texts = []
    for g in range(20):
        base = [f"g{g}w{x}" for x in rng.integers(0, 10**6, 3000)]
        texts += [" ".join(base), " ".join([*base[:-1], "edited"]), " ".join([*base[:-6], "cut"])]
    texts += ["", "solo"]
    got = {r.doc_id: r.component_id for r in simhash.similar_groups(docs_of(spark, texts), bands=0).collect()}
    f = [simhash.set_print(simhash.shingle_set(t.encode(), 5), 1)[0] for t in texts]
    near = [(a, b) for a in range(60) for b in range(a) if ((f[a] ^ f[b]) & (1 << 64) - 1).bit_count() <= 2]
    assert len(near) >= 40 and got == dict(enumerate(brute_components(len(texts), near)))


def brute_jaccard(texts, width=5, alike=0.8):
    """Components of all pairs whose sets of shingles have a Jaccard similarity of at least ``alike``."""
    sets = []
    for t in texts:
        w = WORDS.findall("".join(chr(ord(c) + 32) if "A" <= c <= "Z" else c for c in t or ""))
        sets.append({tuple(w[k : k + width]) for k in range(max(len(w) - width + 1, 1))} if w else set())
    alike_pair = lambda x, y: len(x & y) >= alike * len(x | y)
    pairs = [(a, b) for a in range(len(texts)) for b in range(a) if alike_pair(sets[a], sets[b])]
    return brute_components(len(texts), pairs), pairs


@pytest.mark.parametrize("limit", [1_000_000, 400])
def test_similar_groups_match_brute_jaccard(spark, limit):
    rng = np.random.default_rng(18)
    texts = []
    for g in range(60):  # one to eight edits in 200 words: similarities from 0.66 to 0.95, most of them near 0.8
        base = [f"g{g}w{x}" for x in rng.integers(0, 10**6, 200)]
        copy = [*base]
        for at in rng.choice(40, 1 + g % 8, replace=False):
            copy[int(at) * 5] = "edited"
        texts += [" ".join(base), " ".join(copy)]
    crowd = [f"c{x}" for x in rng.integers(0, 10**6, 60)]
    texts += [" ".join([*crowd, *(f"t{k}" for k in rng.integers(0, 10**6, 3))]) for _ in range(120)]
    texts += [" ".join([*crowd, *["again and again and again"] * 40]), None, " ", "Two words", "two  words"]
    want, pairs = brute_jaccard(texts)
    got = {r.doc_id: r.component_id for r in simhash.similar_groups(docs_of(spark, texts), crowd=limit).collect()}
    assert got == dict(enumerate(want)) and 24 < sum(a < 120 for a, _ in pairs) < 50


def test_similar_groups_whole_table(spark):
    docs = spark.read.parquet("/root/testdata/sf0.01/documents.parquet")
    rows = sorted((r.doc_id, r.text) for r in docs.collect())
    want, _ = brute_jaccard([t for _, t in rows])
    got = {r.doc_id: r.component_id for r in simhash.similar_groups(docs).collect()}
    assert got == {i: rows[c][0] for (i, _), c in zip(rows, want, strict=True)}


# 2 -------------------------------------------------------------------------------------------------


def plain_substring(texts, window=13):
    first = {}
    for i in sorted(texts):
        w = WORDS.findall(texts[i] or "")
        for k in range(len(w) - window + 1):
            first.setdefault(tuple(w[k : k + window]), i)
    out = {}
    for i, t in texts.items():
        w = WORDS.findall(t or "")
        gone = set()
        for k in range(len(w) - window + 1):
            if first[tuple(w[k : k + window])] < i:
                gone |= set(range(k, k + window))
        kept = [x for k, x in enumerate(w) if k not in gone]
        out[i] = (len(w), len(gone), hashlib.sha256(" ".join(kept).encode()).hexdigest())
    return out


def test_substring_whole_table(spark, sf):
    texts = {r.doc_id: r.text for r in spark.read.parquet(f"{sf}/documents.parquet").collect()}
    got = {r.doc_id: (r.n_words, r.n_removed, r.kept_sha256) for r in queries.op2_substring_dedup(spark, sf).collect()}
    assert got == plain_substring(texts)


@pytest.mark.parametrize("kw", [{}, {"hot": 2}, {"sketch_bytes": 0}, {"hot": 1, "sketch_bytes": 0, "group_words": 3}, {"sketch_bytes": 0, "group_words": 3}])
def test_substring_edges(spark, kw):
    rng = np.random.default_rng(5)
    passage = " ".join(f"p{i}" for i in range(60))
    noise = lambda n: " ".join(f"n{x}" for x in rng.integers(0, 10**6, n))
    texts = [None, "", "short text", passage, f"{noise(20)} {passage} {noise(9)}", f"{noise(3)}\n{passage}\t{passage}", passage, " ".join(["same"] * 40), " ".join(["same"] * 15), noise(12), " ".join(f"p{i}" for i in range(10, 24)), " ".join(f"p{i}" for i in range(10, 22)), noise(3000)]
    rows = substring.without_repeats(docs_of(spark, texts), **kw).collect()
    got = {r.doc_id: (r.n_words, r.n_removed, hashlib.sha256((" ".join(WORDS.findall(r.text or "")) if r.kept is None else r.kept).encode()).hexdigest()) for r in rows}
    assert got == plain_substring(dict(enumerate(texts)))


def test_substring_null_and_repeated_ids(spark):
    t = " ".join(f"w{i}" for i in range(30))
    df = spark.createDataFrame([(1, t), (1, t), (None, t), (2, t)], "doc_id long, text string")
    got = sorted((r.doc_id or 0, r.n_removed) for r in substring.without_repeats(df).collect())
    assert got == [(0, 0), (1, 0), (1, 0), (2, 30)]


@pytest.mark.parametrize("kw", [{}, {"hot": 1}])
def test_substring_colliding_word_hashes(spark, kw):
    """Words whose 64-bit hashes share their upper halves are different words."""
    import xxhash

    halves, pairs = {}, []
    for k in range(400_000):
        w = f"w{k}"
        other = halves.setdefault(xxhash.xxh64_intdigest(w.encode()) >> 32, w)
        if other != w:
            pairs.append((other, w))
    assert len(pairs) >= 8
    texts = [" ".join([*(f"a{g}x{i}" for i in range(6)), w, *(f"b{g}x{i}" for i in range(6))]) for g, p in enumerate(pairs[:12]) for w in p]
    texts += [texts[0]]
    rows = substring.without_repeats(docs_of(spark, texts), **kw).collect()
    assert {r.doc_id: r.n_removed for r in rows} == {k: 13 * (k == len(texts) - 1) for k in range(len(texts))}


def test_rewrite_with_clashing_names(spark):
    t = " ".join(f"w{i}" for i in range(30))
    df = spark.createDataFrame([(1, t, "x", 5, "y", "z"), (2, f"{t} tail", "x", 5, "y", "z"), (3, None, None, None, None, None)], "doc_id long, text string, _id string, _th int, spans string, row string")
    got = {r.doc_id: tuple(r)[1:] for r in substring.rewrite(df).collect()}
    assert got == {1: (t, "x", 5, "y", "z"), 2: ("tail", "x", 5, "y", "z"), 3: (None, None, None, None, None)}
    assert substring.rewrite(df.limit(0)).columns == df.columns and substring.rewrite(df.limit(0)).count() == 0


# 3 -------------------------------------------------------------------------------------------------


def test_contamination_tolerates_substitutions(spark):
    rng = np.random.default_rng(2)
    noise = lambda n: " ".join(f"n{x}" for x in rng.integers(0, 10**6, n))
    items = [(i, " ".join(f"i{i}w{k}" for k in range(30))) for i in range(5)] + [(9, "too short to count"), (10, None), (None, "x " * 20)]
    bench = spark.createDataFrame(items, "item_id long, text string")
    w = items[1][1].split()
    swapped = [*w]
    swapped[5] = swapped[17] = "other"
    texts = [None, "", items[0][1], f"{noise(50)} {' '.join(swapped).upper()}, {noise(9)}", f"{noise(9)} {' '.join(w[3:16])} {noise(4)}", f"{noise(9)} {' '.join(w[3:10])} {noise(20)}", noise(4000), "too short to count", f"{items[2][1]} {items[3][1]}"]
    for most in (4_000_000, 0):
        got = {r.doc_id: list(r["items"]) for r in decontam.contamination(docs_of(spark, texts), bench, most_seeds=most).collect()}
        assert got == {0: [], 1: [], 2: [0], 3: [1], 4: [1], 5: [], 6: [], 7: [], 8: [2, 3]}
        kept = decontam.drop_contaminated(docs_of(spark, texts), bench, most_seeds=most)
        assert sorted(r.doc_id for r in kept.collect()) == [0, 1, 5, 6, 7]
    assert decontam.contamination(docs_of(spark, []), bench).count() == 0
    assert not decontam.contamination(docs_of(spark, texts), bench.limit(0)).where("contaminated").count()


def test_masks_cover_every_accepted_substitution():
    """All patterns of wrong words in items of 1 to 20 words, in the middle of a document."""
    noise = np.arange(10**6, 10**6 + 50, dtype=np.uint64)
    for n in range(1, 21):
        item = np.arange(1, n + 1, dtype=np.uint64)
        index, need = decontam.Index([(0, item)]), min(13, n)
        wrong = next(k for k in range(need, -1, -1) if need - k >= 0.8 * need)
        for at in range(n - need + 1):
            for bad in itertools.combinations(range(need), wrong):
                doc = np.concatenate((noise[:7], item[at : at + need], noise[20:24]))
                doc[[7 + k for k in bad]] = 5 * 10**6
                assert index.matches(doc, 13, 0.8) == [0]
    for stretch, agree in ((6, 0.5), (9, 0.6), (15, 0.9)):
        item = np.arange(1, stretch + 1, dtype=np.uint64)
        wrong = next(k for k in range(stretch, -1, -1) if stretch - k >= agree * stretch)
        for bad in itertools.combinations(range(stretch), wrong):
            doc = np.concatenate((noise[:3], item))
            doc[[3 + k for k in bad]] = 5 * 10**6
            assert decontam.Index([(0, item)], stretch, agree).matches(doc, stretch, agree) == [0]


def test_contamination_finds_regular_substitutions(spark):
    """Every fifth word substituted, and short items with all the wrong words that they may have; held and joined."""
    items = [(i, " ".join(f"i{i}w{k}" for k in range(n))) for i, n in enumerate((60, 13, 12, 11, 10, 9, 8))]
    bench = spark.createDataFrame(items, "item_id long, text string")
    texts, want = [], {}
    for i, t in items:
        w = t.split()
        for phase in range(5):
            need = min(13, len(w))
            bad = [k for k in range(phase, len(w), 5)]
            swapped = " ".join("other" if k in bad else x for k, x in enumerate(w))
            fits = any(need - sum(a <= k < a + need for k in bad) >= 0.8 * need for a in range(len(w) - need + 1))
            want[len(texts)] = [i] if fits else []
            texts.append(f"some words before {swapped} and after")
    assert sum(map(len, want.values())) > 20
    for most in (4_000_000, 0):
        assert {r.doc_id: list(r["items"]) for r in decontam.contamination(docs_of(spark, texts), bench, most_seeds=most).collect()} == want


def test_contamination_whole_table(spark, sf):
    words = lambda t: re.findall(r"[^\W_]+", (t or "").lower())
    items = {r.item_id: words(r.text) for r in spark.read.parquet(f"{sf}/benchmark.parquet").collect()}
    numbers: dict[str, int] = {}
    coded = lambda ws: np.array([numbers.setdefault(w, len(numbers)) for w in ws], np.int64)
    items = {i: coded(ws) for i, ws in items.items()}
    got = {r.doc_id: set(r["items"]) for r in queries.op3_decontamination(spark, sf).collect()}
    for r in spark.read.parquet(f"{sf}/documents.parquet").collect():
        d = coded(words(r.text))
        assert {i for i, it in items.items() if brute_overlap(d, it)} == got[r.doc_id]


def test_contamination_of_short_items_and_null_ids(spark):
    """Items of five to seven words match whole and unchanged; a null id is judged by its text; extra names clash with nothing."""
    texts = ["ahead one two three four five six behind", "ahead one two three 4 five six behind", "one two three four five six", "one two three four five", None, "red green blue black"]
    rows = [(None if k == 2 else k, t, "c", "b", 1) for k, t in enumerate(texts)] + [(0, texts[0], "c", "b", 1)]
    docs = spark.createDataFrame(rows, "doc_id long, text string, _bad string, bad string, key int")
    bench = spark.createDataFrame([(1, "One two, three four; five six."), (2, "red green blue black"), (None, "ahead one two three 4 five six"), (3, None)], "item_id long, text string")
    for most in (4_000_000, 0):
        got = Counter((r.doc_id, tuple(r["items"])) for r in decontam.contamination(docs, bench, most_seeds=most).collect())
        assert got == {(0, (1,)): 2, (1, ()): 1, (None, (1,)): 1, (3, ()): 1, (4, ()): 1, (5, ()): 1}
        kept = decontam.drop_contaminated(docs, bench, most_seeds=most)
        assert kept.columns == docs.columns and {r.doc_id for r in kept.collect()} - {None} == {1, 3, 4, 5}
        assert decontam.contamination(docs.limit(0), bench, most_seeds=most).count() == 0
        assert decontam.contamination(docs, bench.limit(0), most_seeds=most).where("contaminated").count() == 0


# 4 -------------------------------------------------------------------------------------------------

PAGE = """<!DOCTYPE html><html><head><title>T</title><style>p{}</style><script>var a="</p><p>no</p>";</script></head>
<body><header class="top"><h1>Site</h1></header><nav><ul><li><a href="/">Home</a></li></ul></nav>
<div class="cookie-notice"><p>We use cookies, and more cookies, and we ask you to accept.</p></div>
<div id="page"><main><article><h1>Head &amp; line</h1><p><b>First &eacute; paragraph, with   <i>inline</i> mark&#x21; <br>and a break.</b>
<p>Second one.<p>Third, &lt;angle&gt; text that goes on, and on, for a while.</p><ul><li>One<li>Two</ul>
<aside class="related">Related: stories</aside><form><label>Mail</label><input></form><pre>code  x</pre></article>
<section class="comments"><article><p>A reader says, at some length, that the text is good. Really.</p></article></section></main>
<div class="sidebar"><p>Side text, long enough to look like an article paragraph, or two.</p></div></div>
<footer>&copy; footer text</footer></body></html>"""


def test_html_article_only():
    assert html.extract(PAGE) == "Head & line\nFirst é paragraph, with inline mark! and a break.\nSecond one.\nThird, <angle> text that goes on, and on, for a while.\nOne\nTwo\ncode x"


def test_html_without_semantic_tags():
    body = "".join(f"<p>Sentence number {i}, with some words, and a stop.</p>" for i in range(5))
    page = f'<body><div class="menu"><a href=x>A</a> <a href=y>B</a></div><div class="text"><h2>Title</h2>{body}<p>Tiny.</p></div><div class="ads">Buy now, cheap, today!</div>'
    assert html.extract(page).split("\n") == ["Title", *[f"Sentence number {i}, with some words, and a stop." for i in range(5)], "Tiny."]


def test_html_inline_boilerplate_keeps_the_paragraph():
    page = '<article><p><button>Share</button>Real text, with <span class="ad">buy now</span> a stop.</p><p>Sum: <math><mi>x</mi></math> &lt; 3, and so on.</p></article>'
    assert html.extract(page) == "Real text, with a stop.\nSum: x < 3, and so on."


def gold(page):
    """The blocks of the article of a generated page, by its markup."""
    import html as entities

    body = re.search(r"<article>(.*?)(?:</article>|\Z)", page, re.S)[1]
    parts = [re.sub(r"\s+", " ", entities.unescape(re.sub(r"<br>", " ", re.sub(r"</?b>", "", p)))).strip() for p in re.split(r"</?p>|</?h1>", body)]
    return "\n".join(p for p in parts if p)


def test_html_ratios_decide(spark, sf):
    """Without the threshold nothing is right; without semantic tags, or with names that mislead, the ratios still find the text."""
    pages = [r.html for r in spark.read.parquet(f"{sf}/pages.parquet").collect()]
    plain = [p.replace("<article>", "<div>").replace("</article>", "</div>") for p in pages]
    wrong = [p.replace("<div><h1", '<div class="post-social-history"><h1') for p in plain]
    legal = [p.replace("<div><h1", '<div class="legal"><h1') for p in plain]
    want = [gold(p) for p in pages]
    assert sum(html.extract(p, cut=0.0) == w for p, w in zip(pages, want, strict=True)) == 0
    assert [html.extract(p) for p in plain] == want
    assert sum(html.extract(p) == w for p, w in zip(wrong, want, strict=True)) >= 0.95 * len(want)  # but for pages shorter than their footers

    def share(texts):  # of words, F1 over all pages
        got, true = [Counter(t.split()) for t in texts], [Counter(w.split()) for w in want]
        return 2 * sum((g & t).total() for g, t in zip(got, true, strict=True)) / sum(g.total() + t.total() for g, t in zip(got, true, strict=True))

    assert share([html.extract(p) for p in wrong]) > 0.99 and share([html.extract(p) for p in legal]) > 0.99
    assert share([html.extract(p, evidence=False) for p in plain]) > 0.97  # no name read at all
    assert html.extract('<div class="legal">Only legal text here, and it stays.</div>') == "Only legal text here, and it stays."


def test_html_layout_without_names():
    body = "<p>Text of a paragraph, that says something. Another sentence follows, with commas, and more.</p>" * 6
    page = f"<body><div id=wrap><div id=a1><a href=/>Site</a> Best site</div><div id=b><ul><li><a href=1>One</a><li><a href=2>Two</a></ul></div><div id=c><h2>Title</h2>{body}<table><tr><td>Cell one<td>Two</table><ol><li>x<li>y<ul><li>z</ul></ol></div><div id=d><p>Some side text here.</p></div><div id=e>Bottom line, with text.</div></div>"
    assert html.extract(page).split("\n") == ["Title", *["Text of a paragraph, that says something. Another sentence follows, with commas, and more."] * 6, "Cell one", "Two", "x", "y", "z"]


def test_html_deep_pages_in_bounded_memory():
    import subprocess
    import sys
    from pathlib import Path

    code = "import resource, sys; from iterlearn.llm import html\nfor p in ('<div>' * 200_000 + 'deep', '<div><li>' * 100_000 + 'deep' + '</b>' * 100_000, '<b>' + '<i>' * 100_000 + '</b>' * 100_000 + 'deep'):\n    assert html.extract(p) == 'deep'\nprint(resource.getrusage(resource.RUSAGE_SELF).ru_maxrss // 1024)"
    run = subprocess.run([sys.executable, "-c", code], capture_output=True, text=True, timeout=120, cwd=Path(html.__file__).resolve().parents[2], check=True)
    assert int(run.stdout) < 600


def test_html_edges(spark):
    pages = spark.createDataFrame([(1, "u", None), (2, None, ""), (3, "u", "<p"), (4, "u", "plain text only"), (5, "u", "<div><span>" * 3000 + "deep"), (6, "u", "<article><p>cut off in the mid")], "page_id long, url string, html string")
    got = {r.page_id: r.text for r in html.main_text(pages).collect()}
    assert got == {1: "", 2: "", 3: "", 4: "plain text only", 5: "deep", 6: "cut off in the mid"}
    assert html.main_text(pages.limit(0)).count() == 0


def test_html_whole_table(spark, sf):
    src = {r.page_id: r.html for r in spark.read.parquet(f"{sf}/pages.parquet").collect()}
    for r in queries.op4_html_extraction(spark, sf).collect():
        assert r.text == gold(src[r.page_id]) and r.n_chars == len(r.text)


# 5 -------------------------------------------------------------------------------------------------


def check_shards(rows, texts, shards):
    sizes = Counter(r.shard for r in rows)
    total = len(texts)
    assert [sizes[s] for s in range(shards)] == [total // shards + (s < total % shards) for s in range(shards)]
    for s in range(shards):
        assert sorted(r.slot for r in rows if r.shard == s) == list(range(sizes[s]))
    assert Counter((r.doc_id, r.size, r.text_crc32) for r in rows) == Counter((i, len((t or "").encode()) + 1, zlib.crc32((t or "").encode())) for i, t in texts)


def test_sharding(spark, sf):
    texts = [(r.doc_id, r.text) for r in spark.read.parquet(f"{sf}/documents.parquet").collect()]
    check_shards(queries.op5_sharding(spark, sf).collect(), texts, 8)
    odd = [(None, None), (None, None), (1, ""), (1, "é"), (1, "é"), (2, "x" * 10_000)]
    df = spark.createDataFrame(odd, "doc_id long, text string").repartition(3)
    check_shards(sharding.shard_rows(df, 4, block_rows=1).collect(), odd, 4)
    assert sharding.shard_rows(df.limit(0)).count() == 0


def test_sharding_is_uniform(spark):
    df = spark.range(4000).select(F.col("id").alias("doc_id"), F.lit("t").alias("text")).repartition(5)
    rows = sharding.shard_rows(df, 4, block_rows=100).collect()
    by = Counter((r.shard, r.doc_id // 1000) for r in rows)
    assert all(abs(by[s, q] - 250) < 75 for s in range(4) for q in range(4))
    slots = [r.slot for r in sorted(rows, key=lambda r: r.doc_id)]
    assert abs(np.corrcoef(slots, range(4000))[0, 1]) < 0.08


def test_matrix_margins_and_law():
    m = np.array([sharding.communication_matrix([30, 50, 20], [25, 25, 50], s) for s in range(3000)])
    assert (m.sum(2) == [30, 50, 20]).all() and (m.sum(1) == [25, 25, 50]).all()
    assert np.allclose(m.mean(0), np.outer([30, 50, 20], [25, 25, 50]) / 100, atol=0.2)
    want = 30 * 0.25 * 0.75 * 70 / 99
    assert abs(m[:, 0, 0].var() / want - 1) < 0.12
    rng = np.random.default_rng(0)
    big = [sharding._draw(rng, 700, 300, 100, limit=10, step=30) for _ in range(2000)]
    assert abs(np.mean(big) - 70) < 0.5 and abs(np.var(big) / (100 * 0.7 * 0.3 * 900 / 999) - 1) < 0.15


# 6, 7, 9 -------------------------------------------------------------------------------------------


def held_out(spark, frame, sf, column):
    labels = spark.read.parquet(f"{sf}/labels.parquet").select("doc_id", F.col(column).alias("y"))
    rows = frame.where("held_out").join(labels, "doc_id").collect()
    return np.array([r.score for r in rows]), np.array([r.predicted for r in rows]), np.array([r.y for r in rows])


def test_toxicity_held_out(spark):
    sf = "/root/testdata/sf0.1"
    s, p, y = held_out(spark, queries.op6_toxicity(spark, sf), sf, "toxic")
    assert auc(s, y) > 0.95 and (p[y == 1]).mean() > 0.85 and (p[y == 0]).mean() < 0.02


def test_quality_held_out(spark):
    sf = "/root/testdata/sf0.1"
    s, p, y = held_out(spark, queries.op7_quality(spark, sf), sf, "quality")
    assert auc(s, y) > 0.9 and p[y == 1].mean() > 0.95 and p[y == 0].mean() < 0.4


def test_language_held_out(spark):
    sf = "/root/testdata/sf0.01"
    rows = queries.op9_language_id(spark, sf).where("held_out").join(spark.read.parquet(f"{sf}/documents.parquet").select("doc_id", "lang"), "doc_id").collect()
    assert np.mean([r.lang == r.lang_pred for r in rows]) > 0.97


def test_classifiers_handle_edges(spark):
    texts = [None, "", "123 !!", "you idiot", "the words of " * 20_000, "plain words here"]
    none = docs_of(spark, []), spark.createDataFrame([], "doc_id long, quality int, toxic int")
    for module, y in ((toxicity, "toxic"), (quality, "quality")):
        for model in (module.train(*none), module.fit(["you moron"] * 30 + ["good words here"] * 90, [1] * 30 + [0] * 90)):
            got = {r.doc_id: r.score for r in module.score(docs_of(spark, texts), model).collect()}
            assert sorted(got) == list(range(len(texts))) and all(0 <= s <= 1 for s in got.values())
        assert module.score(none[0], model).count() == 0
    assert len(toxicity.features("", toxicity.Hits({}))) == toxicity.FEATURES
    model = langid.fit([("the cat and dog", "en"), ("le chat et chien", "fr")])
    got = {r.doc_id: (r.lang_pred, r.score) for r in langid.identify(docs_of(spark, [*texts, "le chien"]), model).collect()}
    assert [got[k] for k in (0, 1, 2)] == [("und", 0.0)] * 3 and got[6][0] == "fr"
    assert langid.identify(docs_of(spark, ["x"]), langid.train(none[0])).first().lang_pred == "und"


def test_labelled_sample_is_bounded_and_learns_once(spark):
    docs = spark.createDataFrame([(i, "word " * 100) for i in range(50)] + [(7, "again")] * 5 + [(None, "no number")], "doc_id long, text string")
    labels = spark.createDataFrame([(i, i % 2, 0) for i in range(50)] + [(None, 1, 1)], "doc_id long, quality int, toxic int")
    allowed = sum(zlib.crc32(str(i).encode()) % 5 != 0 for i in range(50))
    texts, y = toxicity.labelled_sample(docs, labels, "quality", 1000)
    assert len(texts) == len(y) == allowed and "no number" not in texts and texts.count("again") <= 1
    assert len(toxicity.labelled_sample(docs, labels, "quality", 1000, most_bytes=2100)[0]) == 4
    assert len(toxicity.labelled_sample(docs, labels, "quality", 6)[0]) == 6


def test_toxicity_features_see_disguise():
    hits = toxicity.Hits({})
    hidden = lambda t: toxicity.features(t, hits)[11]
    for text in ("such an 1di0t here", "an i.d.i.o.t, he is", "a m-o-r-o-n too", "stuuupid thing", "a losssser", "STOOOPID no, stuuuupid yes", "sc*um"):
        assert hidden(text) > 0, text
    for text in ("an idiot", "plain words, nothing else.", "version 1.2.3 of a-b-c", "www.example.org", "", "aaa bbb"):
        assert hidden(text) == 0, text
    assert toxicity.tripled("ééé".encode()) and toxicity.tripled("日日日".encode()) and not toxicity.tripled(b"abcabcabc")
    repeats = toxicity.features("soooo goooood ééééé", hits)[17]
    assert abs(repeats - 1.0) < 1e-12


def test_quality_sizes_and_dictionary_against_plain_compression():
    import zstandard as zstd

    rng = np.random.default_rng(3)
    good = ["".join(rng.choice(list("abcdefgh "), 3000)) for _ in range(30)]
    bad = ["".join(rng.choice(list("0123456789#"), int(n))) for n in rng.integers(10, 5000, 30)]
    m = quality.fit(good + bad, [1] * 30 + [0] * 30, size=20_000)
    sizes = []
    for d in (m.good, m.bad):
        c = zstd.ZstdCompressor(level=m.strength, dict_data=zstd.ZstdCompressionDict(d, dict_type=zstd.DICT_TYPE_RAWCONTENT), write_content_size=False, write_dict_id=False)
        sizes.append([sum(len(c.compress(t.encode()[k : k + m.piece])) for k in range(0, len(t), m.piece)) for t in good + bad])
    a, b = np.array(sizes, float)
    assert np.allclose(m.difference(good + bad), 2 * (b - a) / (a + b))
    long, short = "x" * 5000 + "TAIL" * 300, "brief"
    d = quality.dictionary([long, short, long], 4000)
    assert len(d) <= 4000 + 10 and b"TAIL" in d and b"brief" in d and d.count(b"x") > 100
    assert quality.dictionary([short], 4000) == b"brief" and quality.dictionary([], 10) == b"\n" * 8


def test_language_scores_against_plain_sums(spark, sf):
    docs = spark.read.parquet(f"{sf}/documents.parquet")
    m = langid.train(docs)
    texts = [r.text for r in docs.select("text").collect()]
    langs, _ = m.predict(texts)
    for t, got in zip(texts, langs, strict=True):
        words = regex_words(t)
        if not words:
            assert got == "und"
            continue
        total = np.zeros(len(m.langs))
        for w, n in Counter(words).items():
            total += n * np.array(m.words[w] if w in m.words else plain_backoff(m, w))
        ranked = np.sort(total / len(words))
        assert got == m.langs[int(total.argmin())] or ranked[1] - ranked[0] < 1e-9


def regex_words(text):
    import regex

    return regex.findall(r"[\p{L}\p{M}]+", (text or "").lower())


def plain_backoff(m, w):
    """Mean over the longest n-grams of a word that any language knows."""
    padded = f" {w} "
    for n in range(min(6, len(padded)), 0, -1):
        rows = [m.grams[n - 1][padded[i : i + n]] for i in range(len(padded) - n + 1) if padded[i : i + n] in m.grams[n - 1]]
        if rows:
            return [sum(c) / len(rows) for c in zip(*rows, strict=True)]
    return [m.penalty] * len(m.langs)


def test_isotonic_is_monotone():
    rng = np.random.default_rng(0)
    s = rng.random(500)
    level = Isotonic().fit(s, (rng.random(500) < s).astype(int))
    p = level.predict(np.linspace(-1, 2, 200))
    assert (np.diff(p) >= -1e-12).all() and abs(p[100] - 0.5) < 0.2


# 8 -------------------------------------------------------------------------------------------------


def test_bpe_equals_the_library(spark, sf):
    from tokenizers import Tokenizer

    lib = Tokenizer.from_file(queries.vocabulary_path())
    odd = [None, "", "  \n", "<|endoftext|> a<|startoftext|>b", "ΑΣ ΣΑΣ İ é é", "a" * 3000, "日本語 ½ ⅷ 🙂\x1c\x1fx", "can't we'll I'd", "ab" * 40]
    texts = odd + [r.text for r in spark.read.parquet(f"{sf}/documents.parquet").collect()]
    got = {r.doc_id: r for r in bpe.encode(docs_of(spark, texts), queries.vocabulary_path()).collect()}
    for i, t in enumerate(texts):
        e = lib.encode(t or "", add_special_tokens=False)
        assert (list(got[i].ids), got[i].n_tokens, got[i].decoded) == (e.ids, len(e.ids), lib.decode(e.ids, skip_special_tokens=False))
    rows = bpe.encode(docs_of(spark, texts[:20]), queries.vocabulary_path(), digests=True).collect()
    for r in rows:
        assert r.ids_sha256 == hashlib.sha256(" ".join(map(str, got[r.doc_id].ids)).encode()).hexdigest()


def test_bpe_verification_finds_wrong_proposals():
    tok = bpe.loaded(queries.vocabulary_path())
    rng = np.random.default_rng(4)
    words = ["".join(rng.choice(list("abehinorst"), rng.integers(1, 14))) for _ in range(4000)]
    exact = [tok.merge(w) for w in words]
    assert tok.encode_words(words) == exact
    proposals = [tok.greedy(w) for w in words]
    assert sum(p != e for p, e in zip(proposals, exact, strict=True)) > 100
    for p, e in zip(proposals, exact, strict=True):
        fine = bool(tok.compatible(np.array(p[:-1]), np.array(p[1:])).all()) if len(p) > 1 else bool(tok.sound[p[0]])
        assert fine == (p == e)


# 10 ------------------------------------------------------------------------------------------------


def plain_vectors(rows, threshold=0.93):
    good = [(i, v, y) for i, v, y in rows if y is not None and v and all(x is not None and np.isfinite(x) for x in v) and any(v)]
    ids = [i for i, _, _ in good]
    links, pairs = Counter(), []
    for a, (i, v, y) in enumerate(good):
        for b in range(a):
            j, w, z = good[b]
            if y == z and len(v) == len(w):
                p, q = np.array(v, float), np.array(w, float)
                if p @ q / np.sqrt((p @ p) * (q @ q)) >= threshold:
                    links[i] += 1
                    links[j] += 1
                    pairs.append((a, b))
    order = sorted(range(len(ids)), key=lambda k: ids[k])
    place = {k: r for r, k in enumerate(order)}
    comp = brute_components(len(ids), [(place[a], place[b]) for a, b in pairs])
    out = {i: (0, i) for i, _, _ in rows}
    for k, i in enumerate(ids):
        out[i] = (links[i], ids[order[comp[place[k]]]])
    return out


@pytest.mark.parametrize("kw", [{}, {"leaf": 60, "block": 30, "trees": 4}])
def test_forest_links(spark, kw):
    rng = np.random.default_rng(6)
    rows = []
    for c in range(60):
        base = rng.standard_normal(16)
        rows += [(len(rows) + k, (base + rng.standard_normal(16) * s).tolist(), c % 3) for k, s in enumerate((0, 0.1, 0.25, 0.3))]
    rows += [(len(rows) + k, rows[0][1], 0) for k in range(30)]
    n = len(rows)
    rows += [(n, None, 1), (n + 1, [0.0] * 16, 1), (n + 2, [None] * 16, 1), (n + 3, [float("nan")] * 16, 1), (n + 4, rows[0][1], None), (n + 5, [], 2), (n + 6, [1.0, 2.0], 2), (n + 7, [2.0, 4.0], 2), (n + 8, [float("inf")] * 16, 0)]
    df = spark.createDataFrame(rows, "vec_id long, embedding array<double>, label int").withColumn("rep", F.lit(1)).withColumn("weight", F.lit("x"))
    got = {r.vec_id: (r.n_links, r.component_id, r.kept) for r in forest.near_vectors(df, **kw).collect()}
    want = plain_vectors(rows)
    if not kw:
        assert got == {i: (*x, x[1] == i) for i, x in want.items()}
    else:  # routed through top trees: almost every link, none that is not one
        assert sum(x[0] for x in got.values()) >= 0.95 * sum(x[0] for x in want.values())
        assert all(got[i][0] <= want[i][0] for i in want)
    assert forest.near_vectors(df.limit(0)).count() == 0


@pytest.mark.parametrize("kw", [{}, {"leaf": 400, "block": 400, "sample": 300}])
def test_forest_crowds_of_distinct_vectors(spark, kw):
    """A crowd around one centre, links at the edge of the threshold, among vectors that link with nothing."""
    rng = np.random.default_rng(16)
    centre = rng.standard_normal(64)
    x = np.concatenate((centre + 0.27 * rng.standard_normal((2000, 64)), rng.standard_normal((500, 64))))
    x = x[rng.permutation(len(x))]
    unit = x / np.linalg.norm(x, axis=1)[:, None]
    sim = (unit @ unit.T >= 0.93) & ~np.eye(len(x), dtype=bool)
    df = spark.createDataFrame([(k, v.tolist(), 3) for k, v in enumerate(x)], "vec_id long, embedding array<double>, label int")
    got = {r.vec_id: (r.n_links, r.component_id) for r in forest.near_vectors(df, **kw).collect()}
    comp = brute_components(len(x), [(int(a), int(b)) for a, b in np.argwhere(np.triu(sim))])
    assert sim.sum() > 100_000 and got == {k: (int(sim[k].sum()), comp[k]) for k in range(len(x))}


def link_counts(x, threshold=0.93, step=2000):
    unit = (x / np.linalg.norm(x, axis=1)[:, None]).astype(np.float32)
    return np.concatenate([(unit[k : k + step] @ unit.T >= threshold).sum(1) - 1 for k in range(0, len(x), step)])


@pytest.mark.parametrize("n,rest", [(500, 3000), (4000, 2000), (20_000, 1000), (2000, 18_000)])
def test_forest_recall_of_routed_crowds(spark, n, rest):
    """Crowds of any size, and clusters among 20,000 vectors of one label, with the default leaves: 0.98 of the links, none too many."""
    import pandas as pd

    rng = np.random.default_rng(n)
    seeds = np.repeat(rng.standard_normal((rest // 10, 64)), 10, axis=0)
    x = np.concatenate((rng.standard_normal(64) + 0.2 * rng.standard_normal((n, 64)), seeds + 0.22 * rng.standard_normal(seeds.shape)))
    x = x[rng.permutation(len(x))]
    want = link_counts(x)
    df = spark.createDataFrame(pd.DataFrame({"vec_id": np.arange(len(x)), "embedding": x.tolist(), "label": 1}), "vec_id long, embedding array<double>, label int")
    got = np.zeros(len(x), int)
    for r in forest.near_vectors(df.repartition(8)).collect():
        got[r.vec_id] = r.n_links
    crowd = want > n // 4
    assert got.sum() >= 0.98 * want.sum() and got[~crowd].sum() >= 0.98 * want[~crowd].sum() and crowd.sum() >= n // 2
    assert (got <= want + (want > 1000) * 3).all()  # the reference counts in single precision


def test_forest_whole_table(spark):
    sf = "/root/testdata/sf0.1"
    rows = [(r.vec_id, r.embedding, r.label) for r in spark.read.parquet(f"{sf}/embeddings.parquet").collect()]
    x = np.array([r[1] for r in rows], float)
    x /= np.linalg.norm(x, axis=1)[:, None]
    y = np.array([r[2] for r in rows])
    sim = (x @ x.T >= 0.93) & (y[:, None] == y[None]) & ~np.eye(len(x), dtype=bool)
    want = dict(zip((r[0] for r in rows), sim.sum(1).tolist(), strict=True))
    got = {r.vec_id: r.n_links for r in queries.op10_embedding_dedup(spark, sf).collect()}
    assert sum(got.values()) >= 0.98 * sum(want.values()) and all(got[i] <= want[i] for i in want)


# pipeline ------------------------------------------------------------------------------------------


def brute_overlap(doc, item, stretch=13, agree=0.8):
    """Some stretch of aligned words that agrees in enough places, over every alignment."""
    need = min(stretch, len(item))
    if len(doc) < need:
        return False
    same = doc[:, None] == item[None]
    total = sum(same[t : len(doc) - need + 1 + t, t : len(item) - need + 1 + t].astype(np.int8) for t in range(need))
    return bool(total.max() >= agree * need)


def test_bpe_remembers_a_bounded_number_of_chunks(monkeypatch):
    """What is forgotten is encoded again, with the same ids."""
    monkeypatch.setattr(bpe, "_REMEMBER", 50, raising=False)
    tok, whole = bpe.Tokenizer(queries.vocabulary_path()), bpe.Tokenizer(queries.vocabulary_path())
    texts = [" ".join(f"word{k * 7 % 90} often q{k}" for k in range(at, at + 20)) for at in range(0, 2000, 20)]
    want = whole.encode_batch(texts)
    assert [tok.encode_batch([t])[0] for t in texts] == want
    assert len(tok.memory) + len(tok.older) < 300 and "often" in tok.memory


def test_bpe_remembers_a_bounded_number_of_words(monkeypatch):
    """Words of new chunks are encoded once while they are remembered; what is forgotten gets the same ids again."""
    tok, small = bpe.Tokenizer(queries.vocabulary_path()), bpe.Tokenizer(queries.vocabulary_path())
    texts = [" ".join(f"word{chr(97 + k % 7)}{mark}" for k in range(20)) for mark in ("", ",", "!", "?", ")", ";")]
    seen, real = [], tok.encode_words
    monkeypatch.setattr(tok, "encode_words", lambda words: seen.extend(words) or real(words))
    want = [tok.encode_batch([t])[0] for t in texts]
    assert len(seen) == len(set(seen)) == 7 + 5
    monkeypatch.setattr(bpe, "_REMEMBER", 5)
    monkeypatch.setattr(bpe, "_REMEMBER_WORDS", 5)
    assert [small.encode_batch([t])[0] for t in texts * 3] == want * 3
    assert len(small.words) + len(small.older_words) < 30


def test_bpe_scan_equals_heap(monkeypatch):
    tok, rng = bpe.loaded(queries.vocabulary_path()), np.random.default_rng(5)
    words = ["".join(rng.choice(list("aabehinorst"), rng.integers(1, 40))) for _ in range(1500)] + ["a", "aaaaaaa", "ababababab"]
    scanned = [tok.merge(w) for w in words]
    monkeypatch.setattr(bpe, "_SCAN", 0)
    assert [tok.merge(w) for w in words] == scanned


def test_pipeline_edges(spark, tmp_path):
    """Nulls in any column, repeated ids, clashing names and an empty table go through every stage."""
    import corpus_pipeline as p

    extra = "_bad string, _keep long, _id long, _th long, spans string, row string, held int, component_id long, score double, key string"
    passage = " ".join(f"w{i}" for i in range(60))
    texts = [(1, passage), (2, f"{passage} and a tail of other words that no text shares with it at all here"), (None, "row without a number"), (None, None), (3, None), (4, ""), (5, "solo"), (5, "other text of the same number"), (6, " ".join(f"x{i}" for i in range(4000)))]
    rows = [(i, t, None, None, None, *["z", 1, 2, 3, "s", "r", 4, 5, 0.5, "k"]) for i, t in texts]
    for name, data, schema in (("documents", rows, f"{DOCS}, {extra}"), ("labels", [(1, 1, 0), (None, None, 1)], "doc_id long, quality int, toxic int"), ("benchmark", [(1, "nothing of these eight words is anywhere in here"), (None, None)], "item_id long, text string")):
        spark.createDataFrame(data, schema).write.parquet(f"{tmp_path}/full/{name}.parquet")
        spark.createDataFrame([], schema).write.parquet(f"{tmp_path}/none/{name}.parquet")
    out = p.run(spark, f"{tmp_path}/full").collect()
    got = sorted((r.doc_id or 0, r.n_tokens > 0) for r in out)
    assert got == [(0, False), (0, True), (1, True), (2, True), (3, False), (5, True), (5, True), (6, True)]
    docs = spark.read.parquet(f"{tmp_path}/full/documents.parquet")
    for _, stage in p.STAGES[:-1]:
        docs = stage(spark, docs, f"{tmp_path}/full")
        assert docs.columns == [c.split()[0] for c in f"{DOCS}, {extra}".split(", ")]
    assert p.run(spark, f"{tmp_path}/none").count() == 0


def test_pipeline_against_brute_force(spark, sf):
    import corpus_pipeline as p
    from tokenizers import Tokenizer

    docs = spark.read.parquet(f"{sf}/documents.parquet")
    model = toxicity.train(docs, spark.read.parquet(f"{sf}/labels.parquet"))
    rows = sorted((r.doc_id, r.text) for r in docs.collect())
    rows = [r for r, s in zip(rows, model([t for _, t in rows]), strict=True) if s < 0.5]
    comp, _ = brute_jaccard([t for _, t in rows])
    rows = [r for k, r in enumerate(rows) if comp[k] == k]
    cut = plain_substring(dict(rows))
    bench = [(r.item_id, decontam.word_codes(r.text)) for r in spark.read.parquet(f"{sf}/benchmark.parquet").collect()]
    out = p.run(spark, sf).collect()
    assert [n for n, _ in p.STAGES] == ["toxicity", "simhash_near_dedup", "substring_dedup", "benchmark_decontamination", "bpe"]
    lib = Tokenizer.from_file(queries.vocabulary_path())
    kept = {r["doc_id"]: r["text"] for r in substring.rewrite(docs.join(spark.createDataFrame([(i,) for i, _ in rows], "doc_id long"), "doc_id")).collect()}
    for i, t in rows:
        assert hashlib.sha256(" ".join(WORDS.findall(kept[i])).encode()).hexdigest() == cut[i][2]
    clean = {i: t for i, t in kept.items() if not any(brute_overlap(decontam.word_codes(t), c) for _, c in bench if len(c) >= 8)}
    assert {r.doc_id: list(r.ids) for r in out} == {i: lib.encode(t, add_special_tokens=False).ids for i, t in clean.items()}
    assert json.dumps([n for n, _ in p.STAGES])
