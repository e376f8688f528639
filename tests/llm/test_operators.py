"""The training-data operators against brute force, and their edge cases."""

import collections
import html
import math
import re
import zlib

import numpy as np
import pytest
from pyspark.sql import functions as F

from gridsqueeze.llm import ecoc, html_extract, latent_decontam, license_rules, mixing, nbsvm, queries, suffix_lm, tensor_minhash, warc, weak_rules
from gridsqueeze.llm.common import words_of

W = re.compile(r"[^\x20\x09-\x0D]+")
LOW = str.maketrans({c: c.lower() for c in "ABCDEFGHIJKLMNOPQRSTUVWXYZ"})
DOC = "doc_id long, text string, lang string, source string, n_chars long"
ODD = [(1, None, None, None, None), (2, "", "en", "b", 0), (3, " \n\t ", "en", "b", 3), (4, "one", "en", "b", 3), (5, "the cat sat on the mat\x0bé\xa0x", "en", None, 22), (5, "the cat sat on the mat\x0bé\xa0x", "en", None, 22), (None, "the dog ran off with it", "fr", "é", 23), (7, "w " * 30_000, "fr", "a", 60_000), (8, "THE CAT SAT ON THE MAT", "fr", "a", 22)]


@pytest.fixture(scope="module")
def odd(spark):
    return spark.createDataFrame(ODD, DOC)


@pytest.fixture(scope="module")
def none(spark):
    return spark.createDataFrame([], DOC)


@pytest.fixture(scope="module")
def docs(duck):
    return duck.execute("SELECT * FROM documents").df()


def test_words_are_those_of_the_pattern():
    import pyarrow as pa

    texts = ["  a b\n a ", None, "", "\x0b\x1c x\xa0y  ", "z", "\t", " é f g"]
    offsets, ids, vocab = words_of(pa.array(texts))
    got = [[vocab[i].as_py() for i in ids[a:b]] for a, b in zip(offsets[:-1], offsets[1:])]
    assert got == [W.findall(t or "") for t in texts]


# ---- 1 ----


def test_mix_hits_targets(spark, sf_dir):
    r = queries.op1_mixing(spark, sf_dir).toPandas()
    d = spark.read.parquet(f"{sf_dir}/documents.parquet").select("doc_id", "source").toPandas()
    m = r.merge(d, on="doc_id")
    assert (m["taken"] <= 2 * m["size"]).all() and (m["taken"] % m["size"].clip(1) == 0).all()
    g = m.groupby("source").agg(t=("target", "first"), k=("taken", "sum"), s=("size", "sum"), z=("source_size", "first"))
    assert (g["s"] == g["z"]).all() and abs(g["t"].sum() - 1.5 * g["s"].sum()) < 1 and ((g["t"] - g["k"]).abs() <= 8).all()
    again = queries.op1_mixing(spark, sf_dir).toPandas()
    key = ["doc_id", "taken"]
    assert r.sort_values(key)[key].reset_index(drop=True).equals(again.sort_values(key)[key].reset_index(drop=True))


def test_mix_edges(odd, none):
    r = {(x["doc_id"], x["source"]): x for x in mixing.mix(odd).collect()}
    assert len(mixing.mix(odd).collect()) == len(ODD) and r[1, None]["size"] == 0 and r[1, None]["taken"] == 0 and r[7, "a"]["size"] == 30_000
    assert mixing.mix(none).count() == 0
    clash = odd.selectExpr("*", "1 AS size", "2 AS target", "3 AS mix_taken", "4 AS taken")
    assert mixing.mixed(clash).columns == ["doc_id", "text", "lang", "source", "n_chars", "size", "target", "taken", "mix_copies", "mix_taken"]


def test_targets_are_those_of_water_filling(spark):
    def force(sizes, weights, total, cap=2.0):
        target, free, left = [0.0] * len(sizes), list(range(len(sizes))), float(total)
        while free:
            per = left / sum(weights[i] for i in free)
            over = [i for i in free if per * weights[i] > cap * sizes[i]]
            if not over:
                for i in free:
                    target[i] = per * weights[i]
                break
            for i in over:
                target[i] = cap * sizes[i]
                left -= target[i]
            free = [i for i in free if i not in over]
        return target

    assert force([10, 10, 100], [5, 2, 1], 180) == [20, 20, 140]
    rng = np.random.default_rng(5)
    for names, n in ((["b", "a", None], 3), ([f"s{i}" for i in range(60)], 60), (["only"], 1)):
        words = [int(x) for x in rng.integers(0, 1000, n) ** 2]
        got = {r["source"]: r for r in mixing.source_targets(spark.createDataFrame(list(zip(names, words)), "source string, words long").repartition(3), (5, 2, 1), 1.5, 2.0).collect()}
        order = sorted(range(n), key=lambda i: (names[i] is None, names[i] or ""))
        want = force([words[i] for i in order], [(5, 2, 1)[k % 3] for k in range(n)], 1.5 * sum(words))
        assert [got[names[i]]["target"] for i in order] == pytest.approx(want) and [got[names[i]]["source_size"] for i in order] == [words[i] for i in order]
    assert mixing.source_targets(spark.createDataFrame([], "source string, words long"), (5, 2, 1), 1.5, 2.0).count() == 0


def test_knapsack():
    rng = np.random.default_rng(2)
    for _ in range(40):
        length = np.unique(rng.integers(1, 60, 5))
        count = rng.integers(1, 4, len(length))
        sums = {0}
        for s, c in zip(length, count):
            sums = {x + s * k for x in sums for k in range(c + 1)}
        want = int(rng.integers(0, (length * count).sum() + 1))
        take = mixing.fit_lengths(length, count, want)
        assert (take <= count).all() and (take >= 0).all() and abs(int((take * length).sum()) - want) <= min(abs(x - want) for x in sums) + max(length)


# ---- 2 ----


def test_leaks_are_found_and_clean_documents_left(spark, sf_dir, docs, duck):
    items = duck.execute("SELECT * FROM benchmark").df()
    norm = lambda t: " ".join(re.findall(r"\w+", t.lower()))
    want = {(i, k) for k, t in zip(items.item_id, items.text) for i, x in zip(docs.doc_id, docs.text) if norm(t) in norm(x)}
    got = {(r["doc_id"], r["item_id"]) for r in queries.op2_decontamination(spark, sf_dir).collect()}
    assert got == want


def test_paraphrase_and_edges(spark, odd, none):
    item = "which ancient river crossing near the old stone harbour did the northern traders use before the winter storms answer broken amber bridge"
    words = item.split()
    edited = [w if i % 9 else "indeed" for i, w in enumerate(words)]
    filler = "plain talk about gardens and weather that nobody would ever test " * 10
    rows = [(1, filler + item + " " + filler), (2, filler + " ".join(edited) + " " + filler), (3, filler), (4, " ".join(reversed(words)) + filler), (5, None), (6, "")]
    bench = spark.createDataFrame([(9, item), (10, None), (11, ""), (9, item)], "item_id long, text string")
    got = {r["doc_id"] for r in latent_decontam.find_leaks(spark.createDataFrame(rows, "doc_id long, text string"), bench).collect()}
    assert got == {1, 2}
    assert latent_decontam.find_leaks(odd, bench).count() == 0 and latent_decontam.find_leaks(none, bench).count() == 0
    assert latent_decontam.find_leaks(odd, bench.limit(0)).count() == 0
    assert latent_decontam.clean(odd, bench).count() == len(ODD) and latent_decontam.clean(odd, bench).columns == odd.columns
    assert latent_decontam.lcs_length([1, 2, 3, 4], [2, 9, 4, 1]) == 2 and latent_decontam.lcs_length([], [1]) == 0


@pytest.mark.parametrize("n", [5, 12, 40])
def test_no_gate_hides_what_the_rule_accepts(spark, n):
    """56 % of the words with the answer, or 76 % without, the rest new words, in a long text of other benchmark words."""
    rng = np.random.default_rng(n)
    items = [[f"k{rng.integers(300)}" for _ in range(n)] for _ in range(30)]
    rows = []
    for i, words in enumerate(items):
        answer = min(5, n) if i % 2 else 0
        keep = math.ceil((0.56 if answer else 0.76) * n)
        at = {*range(n - answer, n), *rng.choice(n - answer, max(0, keep - answer), replace=False).tolist()}
        around = [f"k{rng.integers(300)}" if x % 3 else f"o{rng.integers(5000)}" for x in range(300)]
        rows.append((i, " ".join(around[:151] + [w if j in at else f"new{i}x{j}" for j, w in enumerate(words)] + around[151:])))
    got = latent_decontam.find_leaks(spark.createDataFrame(rows, "doc_id long, text string"), spark.createDataFrame([(i, " ".join(x)) for i, x in enumerate(items)], "item_id long, text string"))
    assert {i for i, _ in rows} <= {r["doc_id"] for r in got.collect() if r["doc_id"] == r["item_id"]}


def test_scans_together_find_what_one_finds(spark, docs, duck, monkeypatch):
    items = spark.createDataFrame(duck.execute("SELECT item_id, text FROM benchmark").df())
    table = spark.createDataFrame([(i, t) for i, t in zip(docs.doc_id, docs.text)], "doc_id long, text string")
    rows = lambda: sorted((r["doc_id"], r["item_id"], r["lcs_share"], round(r["cosine"], 4)) for r in latent_decontam.find_leaks(table, items).collect())
    one = rows()
    plain = latent_decontam.Index.scans
    monkeypatch.setattr(latent_decontam.Index, "scans", lambda self: plain(self, 7))
    assert one and rows() == one


def test_short_items_inside_text_are_found(spark):
    filler = "plain talk about gardens and weather that nobody would ever test " * 30
    items = ["blue heron morning", "seven amber foxes crossed old bridges quietly", "which copper lantern hung beside the northern gate"]
    rows = [(i, filler + x + " " + filler) for i, x in enumerate(items)] + [(9, filler)]
    got = latent_decontam.find_leaks(spark.createDataFrame(rows, "doc_id long, text string"), spark.createDataFrame(list(enumerate(items)), "item_id long, text string")).collect()
    assert {(r["doc_id"], r["item_id"]) for r in got} == {(0, 0), (1, 1), (2, 2)}


# ---- 3 ----


def test_main_text(spark, sf_dir, duck):
    got = {r["page_id"]: r for r in queries.op3_html_extraction(spark, sf_dir).collect()}
    for pid, page in duck.execute("SELECT page_id, html FROM pages").fetchall():
        body = re.search(r"<article>(.*?)(</article>|$)", page, re.S).group(1)
        body = re.sub(r"<[^>]*>", "", re.sub(r"</?(p|br|h1)[^>]*>", " ", body))
        text = " ".join(html.unescape(body).split())
        assert got[pid]["text"] == text and got[pid]["n_chars"] == len(text)


def test_pages_without_articles_lose_what_their_host_repeats(spark):
    foot = "subscribe to our weekly letter and follow us on every network today"
    rows = [(i, "http://H.example/x", f"<html><div>own words number {i} of page {i * 7}<p>&eacute;&amp;x and <b>bo</b>ld{i}</div><div>{foot}</div>") for i in range(5)]
    rows += [(6, None, None), (7, "", ""), (8, "http://h.example/y", "<p>a < b <script>no()</script><nav>menu</nav><div class='sidebar'>side</div>text<!-- c --></p><form>f</form>")]
    got = {r["page_id"]: r["text"] for r in html_extract.main_text(spark.createDataFrame(rows, "page_id long, url string, html string")).collect()}
    assert got[3] == "own words number 3 of page 21 é&x and bold3" and got[6] == got[7] == "" and got[8] == "a < b text"
    assert html_extract.main_text(spark.createDataFrame([], "page_id long, url string, html string")).count() == 0
    assert html_extract.blocks("<article>x<section class='comments'>c</section>y</article>z") == [(2, "x"), (2, "y"), (1, "z")]


def test_pages_with_articles_count_for_what_their_host_repeats(spark):
    """One page without an article: its footer is known from pages with one, its text is a copy of an article and stays."""
    foot = "subscribe to our weekly letter and follow us on every network today"
    body = "ten words that an article and its copy both have in them"
    rows = [(i, "http://h/x", f"<article>{body}</article><div>{foot}</div>") for i in range(3)]
    rows += [(3, "http://h/y", f"<div>{body}</div><div>{foot}</div>"), (4, "http://other/y", f"<div>{foot}</div>")]
    got = {r["page_id"]: r["text"] for r in html_extract.main_text(spark.createDataFrame(rows, "page_id long, url string, html string")).collect()}
    assert got == {0: body, 1: body, 2: body, 3: body, 4: foot}


@pytest.mark.parametrize(
    "page, want",
    [
        ('<body class="has-sidebar"><article>a b</article></body>', "a b"),
        ('<div class="content-with-sidebar"><p>a</p><p>b</p></div>', "a b"),
        ('<div id="search-results-legal"><article>a b</article>x</div>', "a b"),
        ("<article><header><h1>Title</h1></header><p>a</p><footer>by me</footer></article>", "Title a"),
        ('<article><p class="ad">buy<p>a<p>b</article>', "a b"),
        ('<article><p>a <span class="ad">BUY <span>NOW</span></span> b<em>c</em></p></article>', "a bc"),
        ('<nav><article>teaser</article></nav><main>a<aside>x</aside><form>f</form><section class="comments"><p>c</section> b</main>', "a b"),
        ('<ul class="menu"><li>m<li>n</ul><p>a</p><div class="cookieNotice">c</div><div hidden>h</div>', "a"),
        ("<table><tr><td class=ad>x<td>a<tr><td>b</table>", "a b"),
        ("<p>a&lt;b&nbsp;&#65;<br>c<script>if (a < b) x()</script><style>p{}</style><!-- no -->", "a<b A c"),
        ("plain", "plain"),
    ],
)
def test_blocks_of_odd_pages(page, want):
    assert html_extract.join_blocks(html_extract.blocks(page), None) == want


def test_runs_cover_what_a_whole_suffix_array_finds(spark):
    """The words covered by repeated substrings of RUN words or more, from sorted suffixes of all pages of a host."""
    rng, run = np.random.default_rng(4), html_extract.RUN
    foot = [f"f{i}" for i in range(20)]
    texts = [[f"u{rng.integers(9)}" for _ in range(30)] + foot[rng.integers(0, 6) : rng.integers(10, 21)] + [f"v{i}x{j}" for j in range(5)] for i in range(12)]
    suffixes = sorted((t[k:], i, k) for i, t in enumerate(texts) for k in range(len(t)))
    cover = [np.zeros(len(t), bool) for t in texts]
    for x, (a, i, k) in enumerate(suffixes):
        for step in (-1, 1):  # the longest prefix that a neighbour of another page shares
            y = x + step
            while 0 <= y < len(suffixes):
                b, j, _ = suffixes[y]
                n = next((m for m, (p, q) in enumerate(zip(a, b)) if p != q), min(len(a), len(b)))
                if n < run or j != i:
                    cover[i][k : k + (n if n >= run else 0)] = True
                    break
                y += step
    pages = spark.createDataFrame([(i if i else None, "http://h/", "<div>" + " ".join(t) + "</div>", 1) for i, t in enumerate(texts)], "page_id long, url string, html string, URL_ int")
    got = {r["page_id"] or 0: r["text"] for r in html_extract.main_text(pages).collect()}
    assert any(c.any() for c in cover) and got == {i: " ".join(w for w, c in zip(t, cover[i]) if not c) for i, t in enumerate(texts)}


# ---- 4 ----


def test_lm_base_counts_and_held_out(spark, sf_dir, docs):
    got = {r["doc_id"]: r for r in queries.op4_lm_scoring(spark, sf_dir).collect()}
    tok = {i: W.findall(t.translate(LOW)) + ["\n"] for i, t in zip(docs.doc_id, docs.text)}
    c = collections.Counter(w for i, t in tok.items() if zlib.crc32(str(i).encode()) % 10 for w in t)
    n, v = sum(c.values()), len(c)
    for i, t in tok.items():
        r = got[i]
        assert r["held_out"] == (zlib.crc32(str(i).encode()) % 10 == 0) and r["n_tokens"] == len(t) and r["n_known"] == sum(c[w] > 0 for w in t) and r["train_tokens"] == n
        assert r["base_score"] == pytest.approx(sum(math.log10((c[w] + 0.1) / (n + 0.1 * (v + 1))) for w in t), rel=1e-9)
        assert -math.inf < r["score"] < 0


def lm_by_force(rows):
    """log10 probability of the text of each (text, learnt from) row, from dictionaries of whole contexts."""
    start, end, deep, off = "S", "E", suffix_lm.DEPTH, suffix_lm.DISCOUNT
    stream = [[start] * deep + [bytes([x]) for x in b"".join(w.encode() + b" " for w in W.findall((t or "").translate(LOW)))] + [end] for t, _ in rows]
    n = [collections.defaultdict(collections.Counter) for _ in range(deep + 1)]
    for (_, learnt), s in zip(rows, stream):
        for i in range(deep, len(s) if learnt else 0):
            for d in range(deep + 1):
                n[d][tuple(s[i - d : i])][s[i]] += 1
    kept = set()

    def p(ctx, sym):
        longest = next((ctx[len(ctx) - d :] for d in range(len(ctx), -1, -1) if ctx[len(ctx) - d :] in kept), None)
        if longest is None:
            return 1 / 256
        c = n[len(longest)][longest]
        size = sum(c.values())
        rest = p(longest[1:], sym) if longest else 1 / 256
        return (max(c[sym] - off, 0) + off * len(c) * rest) / size

    for d in range(deep + 1):
        new = set()
        for ctx, c in n[d].items():
            size = sum(c.values())
            gain = sum(k * math.log(k / size / (p(ctx[1:], x) if d else 1 / 256)) for x, k in c.items())
            if not d or size >= suffix_lm.MIN_COUNT and gain >= suffix_lm.MIN_GAIN:
                new.add(ctx)
        kept |= new
    assert any(len(x) == deep for x in kept)
    return [sum(math.log10(p(tuple(s[i - deep : i]), s[i])) for i in range(deep, len(s))) for s in stream]


def test_lm_score_is_that_of_the_tree_by_force(spark, docs):
    rows = [(t[:400], i % 3 > 0) for i, t in enumerate(docs.text[:60])] + [(t, i % 2 == 0) for i, (_, t, *_) in enumerate(ODD[:6])] + [("naïve \x00 ZEBRA\x1c x", False), ("w " * 300, True)]
    table = spark.createDataFrame([(i, t, x) for i, (t, x) in enumerate(rows)], "doc_id long, text string, learn boolean").repartition(3)
    got = {r["doc_id"]: r["score"] for r in suffix_lm.score(table, F.col("learn")).collect()}
    for i, want in enumerate(lm_by_force(rows)):
        assert got[i] == pytest.approx(want, rel=1e-5, abs=1e-6)


def test_lm_pieces_do_not_change_the_score(spark, docs, monkeypatch):
    """Small segments, several blocks and partial merges give the scores of one block."""
    import gridsqueeze.llm.suffix_lm as lm

    table = spark.createDataFrame([(i, t) for i, t in enumerate(docs.text[:80])] + [(900, "x" * 5000 + " y"), (None, None)], "doc_id long, text string")
    one = sorted((r["doc_id"] or -1, r["base_score"], round(r["score"], 3)) for r in lm.score(table.coalesce(1)).collect())
    for name, value in (("SEGMENT", 256), ("FAN", 2), ("BLOCK_BYTES", 20_000)):
        monkeypatch.setattr(lm, name, value)
    b = lm.Block.of(*(lambda x: (len(x), __import__("pyarrow").compress(x.tobytes(), "zstd", asbytes=True)))(lm.normalised(__import__("pyarrow").array(["a bc", None, "x" * 900 + " y", "z"]))))
    parts = list(b.segments())
    assert parts[0][0] == 0 and parts[-1][1] == len(b.data) and all(x[1] == y[0] and lm._BREAK[b.data[y[0] - 1]] for x, y in zip(parts, parts[1:]))
    many = sorted((r["doc_id"] or -1, r["base_score"], round(r["score"], 3)) for r in lm.score(table.repartition(4)).collect())
    assert [x[0] for x in one] == [x[0] for x in many] and all(a[1] == pytest.approx(b[1]) and a[2] == pytest.approx(b[2], abs=0.01) for a, b in zip(one, many))


def test_lm_held_out_texts_score_above_the_base(spark):
    r = suffix_lm.score(spark.read.parquet("/root/testdata/sf0.01/documents.parquet")).where("held_out").agg(F.sum("score"), F.sum("base_score")).first()
    assert r[0] > r[1]


def test_lm_edges(spark, odd, none):
    got = suffix_lm.score(odd.selectExpr("*", "1 AS learn", "2 AS block", "3 AS size")).collect()
    assert len(got) == len(ODD) and all(r["score"] < 0 and math.isfinite(r["base_score"]) for r in got)
    assert {r["n_tokens"] for r in got if r["doc_id"] in (1, 2, 3)} == {1}
    assert suffix_lm.score(none).count() == 0
    unlearnt = suffix_lm.score(odd, F.lit(False)).collect()
    assert {round(r["score"] / math.log10(1 / 256)) for r in unlearnt if r["doc_id"] == 4} == {5} and all(r["train_tokens"] == 0 for r in unlearnt)


def test_lm_score_depends_on_the_order_of_tokens(spark):
    rng = np.random.default_rng(3)
    follow = {f"w{i}": [f"w{(7 * i + j) % 40}" for j in (1, 2)] for i in range(40)}

    def walk(n):
        out = ["w0"]
        while len(out) < n:
            out.append(follow[out[-1]][rng.integers(2)])
        return out

    held = [walk(60) for _ in range(5)]
    rows = [(i, " ".join(walk(60)), True) for i in range(200)] + [(1000 + i, " ".join(x), False) for i, x in enumerate(held)] + [(2000 + i, " ".join(rng.permutation(x).tolist()), False) for i, x in enumerate(held)]
    got = {r["doc_id"]: r for r in suffix_lm.score(spark.createDataFrame(rows, "doc_id long, text string, learn boolean"), F.col("learn")).collect()}
    assert len(got) == len(rows)
    for i in range(5):
        a, b = got[1000 + i], got[2000 + i]
        assert a["base_score"] == pytest.approx(b["base_score"]) and a["score"] > b["score"] + 30
    # two words may follow each
    assert got[1000]["score"] / 60 > math.log10(0.4)


def test_lm_tree_keeps_a_divergent_context_at_any_size():
    """A context seen eight times, which always goes on alike, beside ten million symbols that are something else."""
    a, b, c, many = 97, 98, 99, 10_000_000
    rows = {(a, a, a): many, (a, a, b): 8, (a, b, c): 8}  # the symbols before last, last and next
    keys = np.array(sorted((y << 16) | (x << 8) | z for x, y, z in rows), np.uint64)
    n = np.array([rows[(int(k) >> 8) & 255, int(k) >> 16, int(k) & 255] for k in keys])
    tree = suffix_lm.Tree.fit(keys, n, range(3), 2, np.full(len(keys), 1 / 256))
    assert b in tree.ctx[1].tolist() and (b << 8) | a not in tree.ctx[2].tolist()


# ---- 5 ----


def test_licences(spark, sf_dir, docs, odd, none):
    cues = {"MIT": "MIT License", "Apache-2.0": "Apache License", "GPL-3.0": "GNU General", "CC-BY-NC": "CC BY-NC", "All rights reserved": "All rights reserved"}
    want = {i: {k for k, v in cues.items() if v in t} for i, t in zip(docs.doc_id, docs.text)}
    got = {r["doc_id"]: set((r["licenses"] or "").split(",")) - {""} for r in queries.op5_license_scan(spark, sf_dir).collect()}
    assert got == want
    assert license_rules.scan(odd).count() == len(ODD) and license_rules.scan(none).count() == 0
    mit = 'Permission is hereby granted, free of charge, to any person obtaining a copy of this\nsoftware and associated documentation files (the "Software"), to deal in it.\nThe above copyright notice and this permission notice shall be included in all copies\nor substantial portions of the Software.'
    assert license_rules.match(mit) == (["mit-grant", "mit-include"], ["MIT"])
    assert license_rules.match("# SPDX-License-Identifier: BSD-3-Clause")[1] == ["BSD-3-Clause"] and license_rules.match("no licence here") == ([], [])


@pytest.mark.parametrize(
    "text, want",
    [
        ("We saw acc by the river. Then acc 0 was free.", []),
        ("cc by mail please", []),
        ("x " * 1500 + "all rights reserved", ["All rights reserved"]),
        ("Text under CC_BY 4.0 here", ["CC-BY"]),
        ("/* SPDX-License-Identifier: (MIT OR Apache-2.0) */\nint x;", ["MIT", "Apache-2.0"]),
        ("# spdx-license-identifier: gpl-2.0-only", ["GPL-2.0-only"]),
        ("// SPDX-License-Identifier: LicenseRef-Own-1", ["LicenseRef-Own-1"]),
        ("This program is free software: you can redistribute it and/or modify\nit under the terms of the GNU General Public License as published by\nthe Free Software Foundation, either version 3 of the License, or\n(at your option) any later version.\n\nThis program is distributed in the hope that it will be useful,\nbut WITHOUT ANY WARRANTY; without even the implied warranty.", ["GPL-3.0"]),
        ("Redistribution and use in source and binary forms, with or without\nmodification, are permitted provided that the following conditions are met:\n\n1. Redistributions of source code must retain the above copyright notice, this list.\n\n2. Redistributions in binary form must reproduce the above copyright notice, too.\n\n3. Neither the name of the holder nor\nthe names of\nits\ncontributors\nmay be used to endorse or promote products derived from it.", ["BSD-3-Clause"]),
        ("Copyright 2020 X\nPermission is hereby granted, free of charge, to any person obtaining a copy of this software and associated documentation files (the 'Software').", ["MIT"]),
        ("released under the MIT Licence\nand more prose", ["MIT"]),
        ("", []),
    ],
)
def test_licence_notices(text, want):
    assert license_rules.match(text)[1] == want


@pytest.mark.parametrize("n", [1, 100, 900, 40_000])
def test_licence_in_a_long_sentence(n):
    around = "more words " * n
    assert license_rules.match(f"{around}licensed under the mit license {around}")[1] == ["MIT"]
    assert license_rules.identify(license_rules.normalise(f"neither the name of {around}x may be used to endorse or promote products {around}here")) == "bsd-endorse"
    assert license_rules.match(f"{around}is free software you can redistribute it and or modify it under the terms of the gnu general public license {around}x")[1] == ["GPL"]
    assert license_rules.match(f"the above copyright notice and this permission notice {around}shall be included in all copies or substantial portions of the software")[0] == ["mit-include"]
    # nothing may precede or follow these
    assert license_rules.identify("so you may not use this file except in compliance with the license") is None
    assert license_rules.identify("you may not use this file except in compliance with the license ever") is None


# ---- 6, 7 ----


def test_pipeline_rejects_what_the_classifier_calls_bad(spark, sf_dir):
    import corpus_pipeline
    from gridsqueeze.llm.common import read

    docs = read(spark, sf_dir, "documents")
    kept = {r["doc_id"] for r in corpus_pipeline.quality_classifier(spark, docs, sf_dir).select("doc_id").collect()}
    assert kept == {r["doc_id"] for r in queries.op6_quality_classifier(spark, sf_dir).where("predicted = 1").collect()}


def test_classifier(spark, sf_dir, odd, none, duck):
    r = nbsvm.classify(spark.read.parquet("/root/testdata/sf0.01/documents.parquet"), spark.read.parquet("/root/testdata/sf0.01/labels.parquet")).toPandas()
    lab = duck.execute("SELECT * FROM '/root/testdata/sf0.01/labels.parquet'").df()
    m = r.merge(lab, on="doc_id")
    m = m[m.held_out]
    assert len(r) == 1000 and r["score"].between(0, 1).all() and (m["predicted"] == m["quality"]).mean() > 0.93
    labels = spark.createDataFrame([(4, 1, 0), (4, 0, 0), (None, 1, 0), (5, None, 0)], "doc_id long, quality int, toxic int")
    got = nbsvm.classify(odd, labels).collect()
    assert len(got) == len(ODD) and all(0 <= x["score"] <= 1 for x in got)
    assert nbsvm.classify(none, labels.limit(0)).count() == 0


def test_dual_descent_separates():
    rows = [np.array([0, 2]), np.array([0, 3]), np.array([1, 2]), np.array([1, 3])]
    w, b = nbsvm.dual_descent(rows, [np.ones(2)] * 4, np.array([1, 1, -1, -1.0]), 4, np.full(4, 10.0), 200)
    assert all(y * (w[x].sum() + b) > 0.9 for x, y in zip(rows, (1, 1, -1, -1)))


def test_language(spark, odd, none, duck):
    r = ecoc.identify(spark.read.parquet("/root/testdata/sf0.01/documents.parquet")).toPandas()
    m = r.merge(duck.execute("SELECT doc_id, lang FROM '/root/testdata/sf0.01/documents.parquet'").df(), on="doc_id")
    m = m[m.held_out]
    assert len(r) == 1000 and (m["lang_pred"] == m["lang"]).mean() > 0.97
    got = {x["doc_id"]: x for x in ecoc.identify(odd).collect()}
    assert got[1]["lang_pred"] == got[2]["lang_pred"] == got[3]["lang_pred"] == "und" and got[4]["lang_pred"] in ("en", "fr")
    assert ecoc.identify(none).count() == 0
    for k in (2, 4, 7, 40):
        code = ecoc.code_matrix(k)
        assert len({tuple(c) for c in code}) == k


# ---- 8 ----


def test_archive_round_trip(spark, sf_dir, duck):
    import hashlib

    got = queries.op8_warc(spark, sf_dir).collect()
    pages = duck.execute("SELECT page_id, html FROM pages").fetchall()
    first = {}
    for pid, h in sorted(pages):
        first.setdefault(h, pid)
    for r in got:
        h = dict(pages)[r["page_id"]]
        assert (r["payload_digest"], r["payload_bytes"]) == (hashlib.sha256(h.encode()).hexdigest(), len(h.encode()))
        assert (r["record_type"], r["refers_to"]) == (("response", None) if first[h] == r["page_id"] or len(h.encode()) < 100 else ("revisit", first[h]))
    assert len(got) == len(pages)


@pytest.mark.parametrize("compression", ["gzip", "none"])
def test_archive_edges_and_pushdown(spark, tmp_path, compression):
    big = "é" * 100_000 + "WARC/1.1\r\n\r\nWARC-Type: response\r\n"
    rows = [(3, "u\r\nX: y", big), (1, "u1", big), (2, None, None), (4, "", ""), (5, "u5", "x" * 99), (6, "u6", "x" * 99), (None, "n", big)]
    path = f"file://{tmp_path}/{compression}"
    pages = spark.createDataFrame(rows, "page_id long, url string, html string").coalesce(1)
    warc.write_archive(warc.to_records(pages), path, compression)
    all_ = {r["page_id"]: r for r in warc.read_archive(spark, path).collect()}
    assert {k: (v["record_type"], v["refers_to"]) for k, v in all_.items()} == {1: ("response", None), 2: ("response", None), 3: ("revisit", 1), 4: ("response", None), 5: ("response", None), 6: ("response", None), None: ("revisit", 1)}
    assert bytes(all_[1]["payload"]) == big.encode() and bytes(all_[2]["payload"]) == b"" and all_[3]["payload"] is None and all_[3]["url"] == "u%0D%0AX: y"
    some = warc.read_archive(spark, path).where("record_type = 'revisit' AND page_id IN (1, 3)")
    assert [r["page_id"] for r in some.collect()] == [3] and "EqualTo" not in some._jdf.queryExecution().executedPlan().toString()
    assert warc.read_archive(spark, path, payload=False).where("payload IS NOT NULL").count() == 0
    assert warc.round_trip(pages.limit(0)).count() == 0


def test_revisits_name_the_record_that_they_refer_to(spark, tmp_path):
    page = "p" * 200
    warc.write_archive(warc.to_records(spark.createDataFrame([(4, "a", page), (2, "b", page)], "page_id long, url string, html string").coalesce(1)), f"file://{tmp_path}/r", "none")
    heads = [warc.parse_headers(x.split(b"\r\n\r\n")[0]) for f in tmp_path.glob("r/*.warc") for x in f.read_bytes().split(b"WARC/1.1")[1:]]
    ids = {h["x-page-id"]: h["warc-record-id"] for h in heads}
    assert len(set(ids.values())) == 2 and [h["warc-refers-to"] for h in heads if h["warc-type"] == "revisit"] == [ids["2"]]


def test_columns_that_clash_do_no_harm(spark, odd):
    """Every operator takes the columns of exactly its names, whatever else is there."""
    more = odd.selectExpr("*", "'x' AS TEXT", "7 AS DOC_ID", "'q' AS Source", "1 AS score", "2 AS size", "true AS kept", "3 AS comp", "4 AS label", "5 AS c0", "6 AS gsq_struct", "8 AS found")
    n = len(ODD)
    labels = spark.createDataFrame([(4, 1, 9), (8, 0, 9)], "doc_id long, quality int, DOC_ID int")
    bench = spark.createDataFrame([(1, "the dog ran off with it", "z")], "item_id long, text string, Text string")
    ids = sorted(str(r[0]) for r in ODD)
    same = lambda df: sorted(str(r["doc_id"]) for r in df.select("doc_id").collect()) == ids
    assert same(mixing.mix(more).select("doc_id")) and same(suffix_lm.score(more)) and same(license_rules.scan(more)) and same(nbsvm.classify(more, labels))
    assert same(ecoc.identify(more)) and same(tensor_minhash.near_duplicates(more)) and same(weak_rules.score_rules(more))
    assert [r["doc_id"] for r in latent_decontam.find_leaks(more, bench).collect()] == [None]
    for left in (latent_decontam.clean(more, bench), weak_rules.kept_rows(more), tensor_minhash.deduplicated(more), nbsvm.accepted(more, nbsvm.fit_model([], np.zeros(0, bool)))):
        assert left.columns == more.columns and left.count() <= n
    pages = spark.createDataFrame([(1, "u", "<article>a</article>", "y", 2)], "page_id long, url string, html string, HTML string, key int")
    assert html_extract.main_text(pages).collect()[0]["text"] == "a" and warc.round_trip(pages).collect()[0]["payload_bytes"] == 20


def test_foreign_gzip_members_are_read(tmp_path):
    import gzip

    a, b = (warc.encode_record("response", i, "u", "d", 3, None, b"abc" * 5000) for i in (1, 2))
    (tmp_path / "x.warc.gz").write_bytes(gzip.compress(a) + gzip.compress(b))
    reader = warc.WarcReader(None, {"path": f"file://{tmp_path}"})
    got = [r for p in reader.partitions() for batch in reader.read(p) for r in batch.to_pylist()]
    assert [(r["page_id"], len(r["payload"])) for r in got] == [(1, 15000), (2, 15000)]


# ---- 9 ----


def shingles(text, width):
    w = W.findall((text or "").translate(LOW))
    return {tuple(w[i : i + width]) for i in range(len(w) - width + 1)} if len(w) >= width else {tuple(w)} if w else set()


def by_force(texts, width):
    sets, up = {i: shingles(t, width) for i, t in texts}, {i: i for i, _ in texts}

    def top(x):
        while up[x] != x:
            x = up[x]
        return x

    ids = sorted(sets)
    for n, a in enumerate(ids):
        for b in ids[n + 1 :]:
            both = len(sets[a] & sets[b])
            if both and 100 * both >= 80 * (len(sets[a]) + len(sets[b]) - both):
                x, y = top(a), top(b)
                up[max(x, y)] = min(x, y)
    return {i: (len(sets[i]), top(i)) for i in ids}


def test_near_duplicates_match_brute_force(spark, sf_dir, docs):
    got = {r["doc_id"]: (r["n_shingles"], r["component_id"]) for r in queries.op9_near_dedup(spark, sf_dir).collect()}
    assert got == by_force(list(zip(docs.doc_id, docs.text)), 4)


def test_near_duplicates_match_sql(spark, sf_dir, duck):
    rows = duck.execute(queries.oracle_sql()["op9_near_dedup"]).fetchall()
    assert sorted(rows) == sorted(tuple(r) for r in queries.op9_near_dedup(spark, sf_dir).select("doc_id", "n_shingles", "component_id", "kept").collect())


@pytest.mark.parametrize("hot", [200, 3])
def test_chains_and_shared_passages(spark, monkeypatch, hot):
    monkeypatch.setattr(tensor_minhash, "HOT", hot)
    rng = np.random.default_rng(8)
    words = lambda n: [f"w{x}" for x in rng.integers(0, 100_000, n)]
    base, rows = words(200), []
    for i in range(30):  # each edits the one before: a chain whose ends differ
        base = list(base)
        base[int(rng.integers(0, 200))] = f"e{i}"
        rows.append((100 + i, " ".join(base)))
    passage = words(120)
    rows += [(200 + i, " ".join(passage + words(40))) for i in range(30)]  # similar, but not similar enough
    centre = words(150)
    for i in range(30):  # edits of one original, the original last
        copy = list(centre)
        for at in rng.integers(0, 150, 4):
            copy[at] = f"c{i}"
        rows.append((300 + i, " ".join(copy)))
    rows.append((999, " ".join(centre)))
    got = {r["doc_id"]: (r["n_shingles"], r["component_id"]) for r in tensor_minhash.near_duplicates(spark.createDataFrame(rows, "doc_id long, text string")).collect()}
    assert got == by_force(rows, 4)


def test_near_duplicate_edges(odd, none):
    got = tensor_minhash.near_duplicates(odd).collect()
    assert len(got) == len(ODD)
    by = {r["doc_id"]: r for r in got}
    assert by[1]["n_shingles"] == by[2]["n_shingles"] == by[3]["n_shingles"] == 0 and by[1]["kept"] and by[None]["kept"] and by[None]["component_id"] is None
    assert by[7]["n_shingles"] == 1 and tensor_minhash.near_duplicates(none).count() == 0
    assert tensor_minhash.deduplicated(odd.selectExpr("*", "1 AS kept", "2 AS rep")).columns[-2:] == ["kept", "rep"]


# ---- 10 ----


def test_rule_counts_match_brute_force(spark, sf_dir, docs, odd):
    def count(t):
        w = W.findall(t or "")
        c = collections.Counter(zip(w, w[1:], w[2:]))
        cover = {i + k for i in range(len(w) - 2) if c[tuple(w[i : i + 3])] > 1 for k in range(3)}
        seen, dup = set(), 0
        for line in (t or "").split("\n"):
            if W.search(line):
                dup += line in seen
                seen.add(line)
        return len(w), sum(map(len, w)), len(re.findall(r"[#*$%&|<>]", t or "")), dup, len(cover)

    names = ("n_words", "word_chars", "n_symbols", "n_dup_lines", "n_repeat_words")
    for r in queries.op10_quality_rules(spark, sf_dir).collect():
        c = count(docs.text[docs.doc_id == r["doc_id"]].iloc[0])
        assert tuple(r[n] for n in names) == c
        assert r["base_failed"] == (c[0] < 50 or 100 * c[4] > 50 * c[0]) and not (r["base_failed"] and r["kept"])
    got = collections.Counter((r["doc_id"], *(r[n] for n in names)) for r in weak_rules.score_rules(odd).collect())
    assert got == collections.Counter((i, *count(t)) for i, t, *_ in ODD)


def test_em_finds_planted_accuracies(none):
    rng = np.random.default_rng(1)
    good = rng.random(20_000) < 0.8
    votes = np.stack([np.where(rng.random(20_000) < 0.3, 0, np.where(rng.random(20_000) < q, 1, -1) * np.where(good, 1, -1)) for q in (0.95, 0.9, 0.85, 0.8)], axis=1)
    pattern, n = np.unique(votes, axis=0, return_counts=True)
    prior, p, q, post = weak_rules.fit_em(pattern, n.astype(float))
    assert abs(prior - 0.8) < 0.03 and abs(p[0, 2] - 0.7 * 0.95) < 0.03 and abs(q[0, 0] - 0.7 * 0.95) < 0.05
    assert weak_rules.score_rules(none).count() == 0


# ---- pipeline ----


def test_pipeline(spark, sf_dir, docs):
    import corpus_pipeline

    at = spark.read.parquet(f"{sf_dir}/documents.parquet").selectExpr("*", "1 AS gsq_note")
    base = weak_rules.score_rules(at).where("kept").select("doc_id").toPandas()["doc_id"]
    for k, (name, stage) in enumerate(corpus_pipeline.STAGES):
        out = stage(spark, at, sf_dir)
        path = f"{spark.conf.get('spark.checkpoint.dir')}/test-{name}"
        out.write.mode("overwrite").parquet(path)
        new = spark.read.parquet(path)
        if k < len(corpus_pipeline.STAGES) - 1:
            assert new.columns == at.columns
        if name == "quality_rules":
            assert sorted(r["doc_id"] for r in new.select("doc_id").collect()) == sorted(base)
        if name == "near_dedup":
            force = by_force([(r["doc_id"], r["text"]) for r in at.select("doc_id", "text").collect()], 5)
            assert sorted(r["doc_id"] for r in new.select("doc_id").collect()) == sorted(i for i, (_, c) in force.items() if c == i)
        assert new.join(at, "doc_id", "left_anti").count() == 0
        at = new
    assert at.columns[-2:] == ["mix_copies", "mix_taken"] and at.where("mix_copies NOT IN (1, 2)").count() == 0
