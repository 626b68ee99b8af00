import random
import re

import numpy as np

from twosite.llm import line_alignment as A


def brute(rows):
    """The stated rule, pair by pair over all documents: (id, text left)."""
    docs = sorted({(i is None, i or 0, t) for i, t in rows if t})
    size = lambda x: len(re.sub(r"[ \t-\r]", "", x))
    texts = {}
    for late, i, t in docs:
        texts.setdefault(t, (late, i))
    holders = {}
    for t, order in texts.items():
        for x in {x.strip(" \t\n\x0b\f\r") for x in t.split("\n")}:
            if size(x) >= A.RARE_CHARS:
                holders.setdefault(x, []).append((order, t))
    out = {}
    for t in texts:
        lines = t.split("\n")
        keys = [x.strip(" \t\n\x0b\f\r") for x in lines]
        partners = {min(holders[x])[1] for x in keys if len(holders.get(x, ())) > 1 and (len(holders[x]) <= A.RARE_CLASSES or size(x) >= A.LONG_CHARS)} - {t}
        gone = set()
        for p in partners:
            for i, j in A.removable(keys, [size(x) for x in lines], [x.strip(" \t\n\x0b\f\r") for x in p.split("\n")]):
                gone.update(range(i, j))
        out[t] = "\n".join(x for i, x in enumerate(lines) if i not in gone)
    left = []
    for i, t in rows:
        if not t:
            left.append((i, t))
            continue
        sizes = [size(x) for x in t.split("\n") if size(x)]
        whole = len(sizes) >= A.BLOCK_LINES or sum(sizes) >= A.BLOCK_CHARS
        left.append((i, "" if whole and texts[t] != (i is None, i or 0) else out[t]))
    return sorted(left, key=str)


def sample(seed, n=90):
    rng = random.Random(seed)
    line = lambda: " ".join("".join(rng.choice("abcdefg") for _ in range(5)) for _ in range(rng.choice((1, 3, 12, 20))))
    pool, rows = [[line() for _ in range(5)] for _ in range(5)], []
    for i in range(n):
        lines = [line() for _ in range(rng.randrange(0, 9))]
        kind = rng.randrange(5)
        if kind == 0:
            at = rng.randrange(len(lines) + 1)
            lines[at:at] = rng.choice(pool)
        elif kind == 1 and rows:
            lines = rng.choice(rows)[1].split("\n")
            if lines and rng.random() < 0.7:
                lines[rng.randrange(len(lines))] = line()
        elif kind == 2:
            lines += ["boilerplate that is long enough to count as a link on its own, whatever holds it", ""]
        rows.append((i, "\n".join(lines)))
    return rows + [(500, None), (501, ""), (502, " \n\t"), (None, rows[0][1]), (None, None), rows[4], (503, rows[8][1] + "\n")]


def test_equals_brute_force(spark):
    for seed in (1, 2):
        rows = sample(seed)
        docs = spark.createDataFrame([(i, t, "r", 7) for i, t in rows], "doc_id long, text string, row string, k int")
        got = sorted(((r["row"].doc_id, r.text) for r in A.align_lines(docs).collect()), key=str)
        assert got == brute(rows)


def test_every_line_survives_somewhere(spark):
    rows = sample(3)
    docs = spark.createDataFrame(rows, "doc_id long, text string")
    left = {x.strip() for r in A.align_lines(docs).collect() for x in (r.text or "").split("\n")}
    assert {x.strip() for _, t in rows for x in (t or "").split("\n")} <= left | {""}


def test_columns_and_empty_table(spark):
    docs = spark.createDataFrame([(1, "a\nb\nc", 5), (2, "a\nb\nc", 5), (3, None, None)], "doc_id long, text string, n_chars int")
    out = A.drop_aligned(docs)
    assert out.schema == docs.schema and {r.doc_id for r in out.collect()} == {1, 3}
    assert A.drop_aligned(docs.limit(0)).count() == 0


def test_patience_blocks():
    assert A.patience([1, 2, 3, 9, 4], [7, 1, 2, 3, 4]) == [(0, 1, 3), (4, 4, 1)]
    assert A.patience([], [1]) == [] and A.rising([]) == []


def test_short_lines_of_many_documents_link(spark):
    block = ["a line of twenty letters", "short", "end"]
    rows = [(i, "\n".join([f"only in document {i}, and in no other", *block])) for i in range(40)]
    docs = spark.createDataFrame(rows, "doc_id long, text string").repartition(3)
    left = {r.doc_id: r.text for r in A.align_lines(docs, by="runs").select("row.doc_id", "text").collect()}
    assert left[0] == rows[0][1] and all(left[i] == f"only in document {i}, and in no other" for i in range(1, 40))


def all_pairs(rows):
    """Lines with words that stay when every document is aligned with every earlier one: (id, lines)."""
    keys = {t: [x.strip(" \t\n\x0b\f\r") for x in t.split("\n")] for _, t in rows}
    size = lambda x: len(re.sub(r"[ \t-\r]", "", x))
    out = []
    for n, (i, t) in enumerate(rows):
        gone = set()
        for _, other in rows[:n]:
            for a, b in A.removable(keys[t], [size(x) for x in keys[t]], keys[other]):
                gone.update(range(a, b))
        out.append((i, [x for k, x in enumerate(keys[t]) if x and k not in gone]))
    return out


def kept(spark, rows):
    docs = spark.createDataFrame(rows, "doc_id long, text string").repartition(3)
    return sorted((r.doc_id, [x.strip() for x in r.text.split("\n") if x.strip()]) for r in A.align_lines(docs, by="runs").select("row.doc_id", "text").collect())


def test_runs_equal_alignment_of_every_pair(spark):
    rng = random.Random(5)
    line = lambda n: " ".join("".join(rng.choice("abcdefg") for _ in range(5)) for _ in range(n))
    pool = [line(rng.choice((1, 1, 2, 8, 20, 45))) for _ in range(12)]
    parts = [[rng.choice([*pool, ""]) for _ in range(rng.randrange(2, 7))] for _ in range(14)]
    rows = [(i, "\n".join(sum((rng.choice(parts) if rng.random() < 0.7 else [rng.choice(pool), line(3)] for _ in range(rng.randrange(1, 6))), []))) for i in range(120)]
    rows = sorted({t: (i, t) for i, t in reversed(rows) if t}.values())
    assert kept(spark, rows) == all_pairs(rows)


def test_lines_first_held_singly(spark):
    lines = [f"line {i} that other texts hold" for i in range(3)]
    rows = [(i, f"head of {i}\n{x}\ntail of {i}") for i, x in enumerate(lines)] + [(8, "\n".join(["eight", *lines])), (9, "\n".join(["nine", *lines, "end"]))]
    assert kept(spark, rows)[3:] == [(8, ["eight", *lines]), (9, ["nine", "end"])]


def test_moved_and_recurring_runs_go():
    a, b = [1, 2, 3, 9, 4, 5, 6, 7], [4, 5, 6, 7, 8, 1, 2, 3]
    gone = lambda a, b: {k for i, j in A.removable(a, [5] * len(a), b) for k in range(i, j)}
    assert gone(a, b) == {0, 1, 2, 4, 5, 6, 7}
    assert gone([7, 1, 2, 3, 8], [5, 1, 2, 3, 6, 1, 2, 3, 4]) == {1, 2, 3}
    assert gone([1, 2, 9, 3], [1, 2, 8, 3]) == set()


def test_run_bounds_equal_plain_runs():
    rng = random.Random(6)
    texts = [[rng.choice((0, 3, 40, 90, 150, 199, 200, 500)) for _ in range(rng.randrange(0, 9))] for _ in range(200)]
    low, high = A.run_bounds(np.array(sum(texts, []), np.int32), np.repeat(np.arange(200), [len(t) for t in texts]))
    want, at = set(), 0
    for t in texts:
        want |= {(at + i, at + j - 1) for i, j in A.runs_of(t)}
        at += len(t)
    assert set(zip(low.tolist(), high.tolist())) == want
    hs = np.array([rng.getrandbits(63) for _ in range(4)] * 2, np.int64)
    first, last = np.array([0, 4, 1, 5, 0]), np.array([2, 6, 3, 7, 3])
    k = A.run_keys(hs, first, last)
    assert k[0] == k[1] and k[2] == k[3] and len(set(k.tolist())) == 3


def plain_rule(rows):
    """Lines with words that stay, by the rule alone: a line goes if it lies in a run of consecutive lines, three with words or 200 characters, that an earlier text has as well."""
    bare = [[x.strip(" \t\n\x0b\f\r") for x in t.split("\n")] for _, t in rows]
    chars = lambda x: len(re.sub(r"[ \t-\r]", "", x))
    out = []
    for n, (i, _) in enumerate(rows):
        mine, gone = bare[n], set()
        for other in bare[:n]:
            for a in range(len(mine)):
                for b in range(len(other)):
                    k = 0
                    while a + k < len(mine) and b + k < len(other) and mine[a + k] == other[b + k]:
                        k += 1
                    words = [x for x in mine[a : a + k] if x]
                    if len(words) >= 3 or sum(map(chars, words)) >= 200:
                        gone.update(range(a, a + k))
        out.append((i, [x for k, x in enumerate(mine) if x and k not in gone]))
    return out


def test_equals_the_plain_rule(spark):
    for seed in (11, 12):
        rng = random.Random(seed)
        line = lambda n: " ".join("".join(rng.choice("abcdefg") for _ in range(5)) for _ in range(n))
        pool = [line(rng.choice((1, 2, 2, 9, 25, 45))) for _ in range(10)]
        rows = [(i, "\n".join(rng.choice([*pool, "", line(2)]) for _ in range(rng.randrange(1, 14)))) for i in range(90)]
        rows = sorted({t: (i, t) for i, t in reversed(rows) if t.strip()}.values())
        assert kept(spark, rows) == plain_rule(rows)


def test_block_of_many_holders_and_a_very_long_text(spark):
    block = ["short line one", "short two", "three"]
    long = "\n".join(f"line {i} of a very long text" for i in range(40_000))
    rows = [(i, "\n".join([f"own {i}", *block, f"end {i}"])) for i in range(60)] + [(100, long), (101, "start\n" + "\n".join(long.split("\n")[500:520]))]
    assert kept(spark, rows)[:60] == [(0, ["own 0", *block, "end 0"]), *[(i, [f"own {i}", f"end {i}"]) for i in range(1, 60)]]
    assert kept(spark, rows)[-1] == (101, ["start"])
