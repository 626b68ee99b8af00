"""Packing, BPE, page text, URL rules, line rules and search against plain versions of themselves."""

import base64
import math
import random
import re
import zlib
from collections import Counter, defaultdict

import numpy as np
from twosite import _tokenizer_assets as vocabularies
import pytest
import tiktoken
from tokenizers import Tokenizer

from twosite.llm import bpe_transducer as B
from twosite.llm import html_text as H
from twosite.llm import line_frequency as L
from twosite.llm import maxscore as S
from twosite.llm import packing as P
from twosite.llm import url_filter as U

ALPHABETS = ["ab th ing the ", "\n\t 　\x1c\x85", "日本語中文字кириллица", "0123½²٣", "!?#'s't're_", "😀é́‍﻿", "ΑΣΣςÀÉÎİ", "aaaaaaaaaaaaaa"]


def odd_text(rng):
    return "".join(rng.choice(rng.choice([*ALPHABETS, chr(rng.randrange(0xD7FF))])) for _ in range(rng.randrange(0, 80)))


def test_bpe_equals_library_and_round_trips(spark):
    path = vocabularies.path("byte_bpe_50k.tiktoken")
    ranks = {base64.b64decode(a): int(b) for a, b in map(bytes.split, open(path, "rb"))}
    library = tiktoken.Encoding("own", pat_str=vocabularies.PATTERN, mergeable_ranks=ranks, special_tokens={})
    rng = random.Random(4)
    rows = [(i, odd_text(rng), 1) for i in range(400)] + [(900, None, 1), (901, "", 1), (902, "x" * 60_000, 1), (None, "word", 1)]
    docs = spark.createDataFrame(rows, "doc_id long, text string, ids int")
    got = {r.doc_id: r for r in B.encode_texts(docs, path, vocabularies.PATTERN).collect()}
    for i, text, _ in rows:
        assert got[i].ids == library.encode_ordinary(text or "") and got[i].decoded == (text or "")
    assert B.digest_texts(docs.limit(0), path, vocabularies.PATTERN).count() == 0


def test_bpe_without_room_for_states(monkeypatch):
    monkeypatch.setattr(B, "STATES_KEPT", 3)
    machine = B.MergeTransducer(B.read_ranks(vocabularies.path("byte_bpe_50k.tiktoken")))
    rng = random.Random(5)
    for _ in range(200):
        word = odd_text(rng).encode()
        assert machine.encode(word) == ([machine.ranks[word]] if word in machine.ranks else machine.merge_all(word) if word else [])


def test_utf8_stream_in_any_cuts():
    text = "aé日😀" * 5
    for size in (1, 2, 3, 5):
        stream, data = B.Utf8Stream(), text.encode()
        assert "".join(stream.feed(data[i : i + size]) for i in range(0, len(data), size)) + stream.close() == text


def test_word_tokenizer_equals_library():
    path = vocabularies.path("word_bpe_49k.json")
    own, library = P.WordTokenizer(path), Tokenizer.from_file(path)
    library.encode_special_tokens = True
    rng = random.Random(6)
    texts = [odd_text(rng) for _ in range(1500)] + ["", "It's <|endoftext|> x's 12ab"]
    for text, ids in zip(texts, own.packed_many(texts), strict=True):
        assert np.frombuffer(ids, "<u4").tolist() == library.encode(text, add_special_tokens=False).ids


def test_packing_places_every_id_once(spark):
    path = vocabularies.path("word_bpe_49k.json")
    own, rng = P.WordTokenizer(path), random.Random(7)
    rows = [(i, " ".join(rng.choice(("one", "two", "three!")) for _ in range(rng.choice((3, 50, 900, 5000)))), "s") for i in range(120)] + [(500, None, "s"), (501, "", "s"), (None, "null id", "s")]
    docs = spark.createDataFrame(rows, "doc_id long, text string, start string")
    pieces = P.pack(docs, path).collect()
    whole = {i: own.packed(t or "") + b"\x02\0\0\0" for i, t, _ in rows}
    by_doc, by_seq = defaultdict(list), defaultdict(list)
    for p in pieces:
        by_doc[p.doc_id].append(p)
        by_seq[p.sequence_id].append(p)
    for i, ids in whole.items():
        at = 0
        for p in sorted(by_doc[i], key=lambda p: p.start):
            assert p.start == at and p.doc_tokens == len(ids) // 4 and p.ids_crc32 == zlib.crc32(ids[4 * at : 4 * (at + p.length)])
            at += p.length
        assert at == len(ids) // 4
    for parts in by_seq.values():
        at = 0
        for p in sorted(parts, key=lambda p: p.offset):
            assert p.offset == at
            at += p.length
        assert at <= 4096 and at & (at - 1) == 0
    assert P.pack(docs.limit(0), path).count() == 0


def test_sum_of_squares_takes_the_best_level():
    rng, rule, counts = random.Random(8), P.SumOfSquares(64), Counter()
    for _ in range(3000):
        n = rng.randrange(1, 65)

        def cost(level, n=n):
            after = counts.copy()
            after[level] -= 1 if level else 0
            if level + n < 64:
                after[level + n] += 1
            return sum(v * v for v in after.values())

        open_levels = [0, *[h for h, c in counts.items() if c and h + n <= 64]]
        level = rule.place(n)
        assert level in open_levels and cost(level) == min(map(cost, open_levels))
        if level:
            counts[level] -= 1
        if level + n < 64:
            counts[level + n] += 1


PAGES = [
    ("<html><head><title>t</title><script>var a='</p>';</script></head><body><nav><ul><li><a href=x>m</a></ul></nav><div class='ad'>Buy now and more and more words</div>"
     "<article><h1>Head &amp; line</h1><p>One <b>two</b>\n three<p>Four&nbsp;five &#233; &quot</p><form>f</form><aside>s</aside></article><div id=comments><p>a reader says much</p></div><footer>&copy;</footer></body>",
     'Head & line\nOne two three\nFour five é "'),
    ("<body><header>site</header><div class=sidebar><p>links and more links of all kinds</p></div><div><p>A long first block of the text of this page, with words.</p><p>Short.</p><p>Another long block of the text of this page.</p></div><footer>foot</footer>",
     "A long first block of the text of this page, with words.\nShort.\nAnother long block of the text of this page."),
    ("<body class='has-sidebar'><div class='cookie-notice'>We use cookies on all pages here</div><article class=post><div class='article-header'><h1>T</h1></div><p>Text of the page.</p><div class='share-buttons'>Share</div></article>", "T\nText of the page."),
    ("<div role=navigation>a b c</div><p>Words of a page that has no article.<br>More words.</p><section class=comments><article class=comment><p>me too, says a reader of it</p></article></section>", "Words of a page that has no article. More words."),
    (None, ""), ("", ""), ("<nav>only</nav>", ""), ("plain words only", "plain words only"), ("<article><p>cut off in a ta", "cut off in a ta"), ("<article><p>cut</p><a hre", "cut"),
]


def test_page_text(spark):
    pages = spark.createDataFrame([(i, "u", h, "t") for i, (h, _) in enumerate(PAGES)] + [(None, None, None, None)], "page_id long, url string, html string, text string")
    out = {r.page_id: r for r in H.extract(pages).collect()}
    for i, (_, text) in enumerate(PAGES):
        assert out[i].text == text and out[i].n_chars == len(text)
    assert out[None].text == ""
    assert H.extract(pages.limit(0)).count() == 0


def test_every_parent_domain_is_looked_up(spark):
    hosts = ["x.a.b.c.d.e.f.example.net", "b.a.b.c.d.e.f.example.net:80", "a.b.c.d.e.f.example.net", "b.c.d.e.f.example.net", "y.z.test", "example.net", ""]
    pages = spark.createDataFrame([(i, f"http://{h}/p") for i, h in enumerate(hosts)], "page_id long, url string")
    listed = spark.createDataFrame([("a.b.c.d.e.f.example.net/",), ("test/",)], "key string")
    assert {r.page_id for r in U.filter_urls(pages, listed, rules=()).collect() if r.verdict == "block"} == {0, 1, 2, 4}


def test_short_paragraphs_beside_a_long_one_stay():
    long, short = "A very long paragraph. " * 300, ["Short paragraph with some forty characters.", "Another one of much the same length, again."]
    paragraphs = "".join(f"<p>{x}</p>" for x in short)
    advert = "<p><a href=x>Buy it now</a></p>"
    far = 3 * advert
    for between in (advert, far):
        assert H.main_text(f"<body><div><p>{long}</p>{between}{paragraphs}</div></body>").split("\n") == [long.strip(), *short]
    assert H.main_text(f"<body><p>{long}</p>{far}<p>Top</p></body>") == long.strip()


def test_url_verdicts(spark):
    cases = {
        "http://a.example.org/en/1": ("a.example.org", "/en/1", "example.org/en/1", "block"),
        "http://a.example.org/en/2?x": ("a.example.org", "/en/2", "org/", "allow"),
        "HTTP://EXAMPLE.org/es/": ("example.org", "/es/", "example.org/es/", "block"),
        "http://notexample.org/es/x": ("notexample.org", "/es/x", "org/", "allow"),
        "https://x.com/de/a#b": ("x.com", "/de/a", "com/de/", "block"),
        "https://spam.net/page/": ("spam.net", "/page/", None, "block"),
        "https://www.spam.net/page/index.html": ("www.spam.net", "/page/index.html", None, "block"),
        "https://fine.net/page": ("fine.net", "/page", None, "allow"),
        "https://a.site.net": ("a.site.net", "", None, "block"),
        "no scheme": ("", "", None, "allow"),
        None: ("", "", None, "allow"),
    }
    pages = spark.createDataFrame([(i, u, "w") for i, u in enumerate(cases)] + [(99, None, "w")], "page_id long, url string, words string")
    listed = spark.createDataFrame([("spam.net/page",), ("site.net/",), (None,), ("site.net/",)], "key string")
    out = {r.page_id: r for r in U.filter_urls(pages, listed).collect()}
    for i, want in enumerate(cases.values()):
        assert (out[i].host, out[i].path, out[i].rule, out[i].verdict) == want
    assert len(out) == len(cases) + 1
    assert U.filter_urls(pages.limit(0), listed.limit(0)).count() == 0


def test_line_rules(spark):
    rng = random.Random(9)
    word = lambda: "".join(rng.choice("abcdé#") for _ in range(rng.randrange(1, 5)))
    rows = []
    for i in range(60):
        lines = [" ".join(word() for _ in range(rng.randrange(0, 12))) for _ in range(rng.randrange(0, 9))]
        if i % 2:
            lines += ["Same  LINE 12 of the host"] * rng.randrange(1, 3)
        if i % 7 == 0:
            lines += [" ".join(["again and again it comes to you here now"] * 3)]
        rows.append((i, "\n".join(lines), "h" if i % 5 else None, 1))
    rows += [(100, None, "h", 1), (101, "", "h", 1), (None, rows[1][1], "h", 1), rows[3]]
    docs = spark.createDataFrame(rows, "doc_id long, text string, source string, k int")
    out = L.judge(docs, line_docs=5).collect()
    split = lambda t: [w for w in re.split(r"[ \t-\r]+", t) if w]
    normal = lambda x: re.sub(r"[1-9]", "0", " ".join(split(x)).lower())
    held = Counter((s, x) for _, t, s, _ in rows for x in {normal(x) for x in (t or "").split("\n") if split(x)})
    hosts = Counter(s for _, _, s, _ in rows)
    want = []
    for i, t, s, _ in rows:
        t = t or ""
        w = split(t)
        windows = [tuple(w[a : a + 8]) for a in range(len(w) - 7)]
        many = Counter(windows)
        inside = {a + k for a, x in enumerate(windows) if many[x] > 1 for k in range(8)}
        lines = [x for x in t.split("\n") if split(x)]
        chars = sum(map(len, w))
        gone = sum(sum(map(len, split(x))) for x in lines if held[s, normal(x)] > 5 and held[s, normal(x)] > 0.005 * hosts[s])
        failed = len(w) < 20 or 100 * len(inside) > 30 * len(w)
        want.append((i, len(w), chars, len(re.findall(r"[#*$%&|<>]", t)), len(lines) - len(set(lines)), len(inside), failed, not failed and gone <= 0.5 * chars, gone))
    assert sorted(map(tuple, out), key=str) == sorted(want, key=str)
    assert L.judge(docs.limit(0)).count() == 0
    assert L.remove_lines(docs).count() == len(rows)


@pytest.mark.parametrize("shard_rows", [8192, 7])
def test_search_equals_brute_force(spark, shard_rows):
    rng = np.random.default_rng(3)
    rows = [(i, [float(v) for v in rng.normal(0, 0.3, 12).round(2)]) for i in range(120)]
    rows += [(200, None), (201, [0.1, None]), (202, [math.nan] * 12), (203, [math.inf]), (None, [0.5] * 12), (204, rows[7][1]), (205, [1.0]), (206, [])]
    frame = spark.createDataFrame(rows, "id long, v array<float>")
    good = frame.where("id is not null").where(S.usable(frame["v"]))
    out = sorted(map(tuple, S.search(good, good.where("id % 50 = 0"), 5, shard_rows=shard_rows, query_rows=2).collect()))
    ints = {i: [math.floor(256 * float(np.float32(x))) for x in v] for i, v in rows if i is not None and v is not None and all(x is not None and math.isfinite(x) for x in v)}
    want = []
    for q in (i for i in ints if i % 50 == 0):
        scored = sorted((-sum(a * b for a, b in zip(ints[q], v)), i) for i, v in ints.items() if i != q)[:5]
        want += [(q, r + 1, i, -s) for r, (s, i) in enumerate(scored)]
    assert out == sorted(want)


def test_search_beyond_doubles(spark):
    big = [(0, [2.5e9, 1.0]), (1, [2.5e9, -5.0]), (2, [2.5e9, 2.0])]
    frame = spark.createDataFrame(big, "id long, v array<double>").select("id", "v")
    out = [tuple(r) for r in S.search(frame, frame.where("id = 0"), scale=1.0).orderBy("rank").collect()]
    assert [r[2] for r in out] == [2, 1]


def test_scores_beyond_64_bits_are_ranked_exactly(spark):
    rows = [(0, [1e30, 1.0]), (1, [1e30, 2.0]), (2, [-1e300, 0.0]), (3, [1e305, 1.0]), (50, [1.0, 2.0])]
    frame = spark.createDataFrame(rows, "id long, v array<double>")
    out = [tuple(r) for r in S.search(frame, frame.where("id = 0")).orderBy("rank").collect()]
    assert [r[2] for r in out] == [3, 1, 50, 2] and {r[3] for r in out} == {2**63 - 1, -(2**63)}


def test_the_threshold_rises_and_prunes():
    rng = np.random.default_rng(4)
    vectors = np.floor(256 * rng.normal(0, 0.3, (5000, 24)) * np.linspace(1.5, 0.05, 24))
    ids, query = np.arange(5000), vectors[17]
    postings, high, low = np.ascontiguousarray(vectors.T), vectors.max(0), vectors.min(0)

    class Counted(np.ndarray):
        read = 0

        def __getitem__(self, key):
            out = np.ndarray.__getitem__(self, key)
            if isinstance(key, tuple):
                Counted.read += out.size
            return out

    best = S.top_k(ids, postings.view(Counted), 17, query, 5, high, low)
    scores = sorted((-int(s), i) for i, s in enumerate(vectors @ query) if i != 17)[:5]
    assert [(int(s), i) for s, i in best] == [(-s, i) for s, i in scores]
    assert Counted.read < 0.6 * vectors.size
    first, Counted.read = Counted.read, 0
    assert S.top_k(ids, postings.view(Counted), 17, query, 5, high, low, float(best[-1][0])) == best and Counted.read < first


def test_frequent_lines_go_and_long_texts_are_judged_whole(spark):
    boiler = "Terms and Conditions 2024 of the site"
    rows = [(i, f"own words of document {i} and no other {'x' * i}\n{boiler.upper() if i % 2 else boiler}", "h") for i in range(60)]
    long = "\n".join(f"line number {'abcdefghij'[i % 10] * (1 + i // 10)}" for i in range(300)) + "\n" + " ".join(f"w{i}" for i in range(60_000))
    rows += [(100, long, "h"), (101, None, "h"), (102, boiler, "other")]
    docs = spark.createDataFrame(rows, "doc_id long, text string, source string")
    left = {r.doc_id: r.text for r in L.remove_lines(docs).collect()}
    assert all(left[i] == rows[i][1].split("\n")[0] for i in range(60)) and left[100] == long and left[101] is None and left[102] == boiler
    judged = {r.doc_id: r for r in L.judge(docs).collect()}
    assert judged[100].n_words == len(long.split()) and judged[100].removed_chars == 0 and judged[0].removed_chars == len(boiler.replace(" ", ""))
