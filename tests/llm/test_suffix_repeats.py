import hashlib
import random
import re
from collections import defaultdict

import pytest

from twosite.llm import suffix_repeats as S


def brute(rows, length):
    """rows: (id, bytes or None). Removed spans by counting every window."""
    at = defaultdict(list)
    for n, (_, data) in enumerate(rows):
        data = data or b""
        for i in range(len(data) - length + 1):
            at[data[i : i + length]].append((n, i))
    covered = defaultdict(set)
    for places in at.values():
        if len(places) > 1:
            for n, i in places:
                covered[n].update(range(i, i + length))
    out = []
    for n, (key, data) in enumerate(rows):
        data = data or b""
        gone = covered[n]
        kept = bytes(b for i, b in enumerate(data) if i not in gone)
        spans = sum(1 for i in gone if i - 1 not in gone)
        out.append((key, len(data), len(gone), spans, hashlib.sha256(kept).hexdigest()))
    return sorted(out, key=str)


def sample(seed, n=60):
    rng = random.Random(seed)
    word = lambda: "".join(rng.choice("abcdé ") for _ in range(rng.randrange(1, 9)))
    text = lambda k: " ".join(word() for _ in range(k))
    shared = [text(120) for _ in range(4)]
    rows = []
    for i in range(n):
        kind = rng.randrange(7)
        t = text(rng.randrange(0, 150))
        if kind == 0:
            t = t + rng.choice(shared) + text(30)
        elif kind == 1 and rows:
            t = rng.choice(rows)[1] or ""
        elif kind == 2 and rows:
            t = list(rng.choice(rows)[1] or "x")
            for _ in range(3):
                t[rng.randrange(len(t))] = "#"
            t = "".join(t)
        elif kind == 3:
            t = t + rng.choice(shared)[: rng.randrange(300, 700)] * 2
        elif kind == 4:
            s = rng.choice(shared)
            a = rng.randrange(len(s) // 2)
            t = t + s[a : a + rng.randrange(395, 600)]
        rows.append((i, t))
    return rows + [(n, None), (n + 1, ""), (n + 2, "a" * 900), (n + 3, "ab" * 500), (3, rows[3][1]), (None, rows[5][1]), (None, None)]


@pytest.mark.parametrize("limit", [S.GROUP_LIMIT, 1])
def test_equals_counting_every_window(spark, limit):
    rows = sample(7)
    docs = spark.createDataFrame([(i, t, 1, "x") for i, t in rows], "doc_id long, text string, k int, row string")
    got = sorted((tuple(r) for r in S.digest_kept(docs, group_limit=limit).collect()), key=str)
    assert got == brute([(i, None if t is None else t.encode()) for i, t in rows], 400)


def test_groups_hold_all_occurrences():
    rng = random.Random(3)
    core = bytes(rng.choice(b"abc") for _ in range(450))
    texts = [bytes(rng.choice(b"xyz") for _ in range(20)) + core + bytes([65 + i]) * 30 for i in range(5)]
    groups = list(S.maximal_repeats(texts, [100] * 5))
    assert any(len(g) == 5 for _, g in groups)


def test_empty_table_and_text_output(spark):
    empty = spark.createDataFrame([], "doc_id long, text string")
    assert S.digest_kept(empty).count() == 0
    long = "é" * 300
    docs = spark.createDataFrame([(1, long + "a", 5), (2, "b" + long, 6), (3, None, 7)], "doc_id long, text string, pos int")
    out = {r.doc_id: r for r in S.remove_repeats(docs).collect()}
    assert out[1].text == "a" and out[2].text == "b" and out[3].text is None and out[3].pos == 7


def test_repeat_across_blocks_of_a_very_long_text(spark):
    rng = random.Random(5)
    long = "".join(rng.choices("abcdefghijklmnop ", k=S.BLOCK + 90_000))
    passage = long[S.BLOCK - 300 : S.BLOCK + 300]
    docs = spark.createDataFrame([(1, long), (2, "X" * 50 + passage + "Y" * 50)], "doc_id long, text string")
    out = {r.doc_id: r for r in S.digest_kept(docs, with_text=True).collect()}
    assert [(out[i].n_removed, out[i].n_spans) for i in (1, 2)] == [(600, 1)] * 2
    assert out[2].text == "X" * 50 + "Y" * 50 and out[1].text == long[: S.BLOCK - 300] + long[S.BLOCK + 300 :]


def test_batches_are_cut_by_bytes():
    import pyarrow as pa

    from twosite.llm.common import slices

    batch = pa.RecordBatch.from_pydict({"id": [1, 2, 3, 4, 5], "text": ["a" * 5, None, "b" * 40, "", "c" * 4]})
    parts = list(slices(batch, "text", 10))
    assert [p["id"].to_pylist() for p in parts] == [[1, 2], [3], [4, 5]] and not list(slices(batch.slice(0, 0), "text"))


def test_a_worker_forgets_what_other_operators_kept(monkeypatch):
    from twosite.llm import common

    forgot = []
    monkeypatch.setattr(common, "KEPT", {"mine": lambda: forgot.append("mine"), "other": lambda: forgot.append("other")})
    assert list(common.freed(lambda batches: (b for b in batches), "mine")([1, 2])) == [1, 2] and forgot == ["other"]


def crowd(seed, n=150):
    """Texts around one passage: whole, cut at either end, or with a letter changed."""
    rng = random.Random(seed)
    text = lambda k: "".join(rng.choices("abcdefghijklmnop ", k=k))
    passage, rows = text(640), []
    for i in range(n):
        p = passage
        if i % 3 == 1:
            p = p[rng.randrange(120) : len(p) - rng.randrange(120)]
        elif i % 3 == 2:
            at = rng.randrange(len(p))
            p = p[:at] + "#" + p[at + 1 :]
        rows.append((i, text(150) + p + text(150)))
    return rows


@pytest.mark.parametrize("length", [400, 280])
def test_large_groups_make_few_rows(spark, monkeypatch, length):
    rows, made = crowd(11), spark.sparkContext.accumulator(0)

    def counted(run, keeps=""):
        def whole(batches):
            for batch in run(batches):
                made.add(batch.num_rows)
                yield batch

        return whole

    monkeypatch.setattr(S, "freed", counted)
    docs = spark.createDataFrame(rows, "doc_id long, text string")
    got = sorted((tuple(r) for r in S.digest_kept(docs, length, group_limit=20).collect()), key=str)
    assert got == brute([(i, t.encode()) for i, t in rows], length)
    assert made.value < 150 * len(rows)  # 400 bytes of one anchor have 337 windows


def test_bands_hold_every_window_once():
    rng = random.Random(2)
    for length in (400, 280, 70):
        for step in S.BANDS:
            for _ in range(50):
                lead = rng.randrange(length - S.GRAM + 1)
                size = rng.randrange(max(length, lead + S.GRAM), lead + length + 1)
                windows = []
                for _, start, stop, c0, c1 in S.band_pieces(size, lead, step, length):
                    inside = range(start, stop - length + 1)
                    assert 1 <= len(inside) <= step and all(w <= c0 < c1 <= w + length for w in inside)
                    windows += inside
                assert sorted(windows) == list(range(size - length + 1))


def passages_of(rows, length):
    """Runs of bytes that repeated windows cover and that have over 50 words, by counting every window."""
    at, out = defaultdict(list), []
    for n, (_, data) in enumerate(rows):
        for i in range(len(data or b"") - length + 1):
            at[data[i : i + length]].append((n, i))
    gone = defaultdict(set)
    for n, i in (x for places in at.values() if len(places) > 1 for x in places):
        gone[n].update(range(i, i + length))
    for n, (key, data) in enumerate(rows):
        runs = "".join("x" if i in gone[n] else " " for i in range(len(data or b"")))
        spans = [(m.start(), m.end()) for m in re.finditer("x+", runs)]
        out.append((key, sum(len(data[a:b].split()) > 50 for a, b in spans)))
    return sorted(out, key=str)


def test_passages_beside_the_digest_equal_counting_every_window(spark):
    rows = sample(11)
    docs = spark.createDataFrame(rows, "doc_id long, text string")
    out, raw = S.digest_kept(docs, passage=280).collect(), [(i, None if t is None else t.encode()) for i, t in rows]
    assert sorted((tuple(r)[:-1] for r in out), key=str) == brute(raw, 400)
    assert sorted(((r.doc_id, r.n_passages) for r in out), key=str) == passages_of(raw, 280)
    with pytest.raises(ValueError):
        S.digest_kept(docs, passage=401)


def test_passages_of_over_50_words_under_400_bytes_are_told(spark, tmp_path):
    rng = random.Random(13)
    word = lambda: "".join(rng.choices("abcdefghij", k=rng.randrange(4, 8)))
    prose = lambda n: " ".join(word() for _ in range(n))
    shared = [prose(55) for _ in range(10)]
    assert all(280 < len(s) < 398 for s in shared)
    texts = [f"{prose(40)} {s} {prose(30)}" for s in shared for _ in range(2)] + [prose(120) for _ in range(20)] + [prose(5) + "y" * 350 + prose(5) for _ in range(2)] + ["", None]
    spark.createDataFrame(list(enumerate(texts)), "doc_id long, text string").write.parquet(str(tmp_path / "documents.parquet"))
    out = {r.doc_id: r for r in S.op2_interval_tree(spark, str(tmp_path)).collect()}
    assert len(out) == len(texts) and not any(r.n_removed or r.repeated for r in out.values())  # the contract's 400 bytes
    assert {i for i, r in out.items() if r.has_passage} == {i for i, r in out.items() if r.n_passages == 1} == set(range(20))
    assert all(out[i].text == t for i, t in enumerate(texts))
