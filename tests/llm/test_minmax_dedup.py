import random
import re

import numpy as np

from twosite.llm import minmax_dedup as M


def shingles(text, size):
    if text is None:
        return frozenset()
    w = re.findall(r"[^\x20\x09-\x0d]+", re.sub("[A-Z]", lambda m: m[0].lower(), text))
    if not w:
        return frozenset()
    size = min(size, len(w))
    return frozenset(tuple(w[i : i + size]) for i in range(len(w) - size + 1))


def brute(rows, size, percent):
    sets = [shingles(t, size) for _, t in rows]
    root = list(range(len(rows)))

    def find(x):
        while root[x] != x:
            x = root[x]
        return x

    for i, a in enumerate(sets):
        for j in range(i):
            if a and sets[j] and 100 * len(a & sets[j]) >= percent * len(a | sets[j]):
                root[find(i)] = find(j)
    groups = {}
    for i, (key, _) in enumerate(rows):
        groups.setdefault(find(i), []).append(key)
    out = []
    for i, (key, _) in enumerate(rows):
        keys = [k for k in groups[find(i)] if k is not None]
        comp = (min(keys) if keys else None) if sets[i] else key
        out.append((key, len(sets[i]), comp, key is not None and key == comp))
    return sorted(out, key=str)


def sample(seed):
    rng = random.Random(seed)
    vocabulary = ["".join(rng.choice("abcdefgh") for _ in range(4)) for _ in range(300)]
    rows = []
    for family in range(12):
        base = [rng.choice(vocabulary) for _ in range(rng.choice((2, 5, 60, 150)))]
        for _ in range(rng.randrange(1, 18)):
            words = list(base)
            for _ in range(rng.randrange(0, 9) if len(words) > 20 else rng.randrange(2)):
                words[rng.randrange(len(words))] = rng.choice(vocabulary)
            rows.append((len(rows), rng.choice((" ", "\n", "  ")).join(words)))
    rows += [(1000, None), (1001, ""), (1002, " \t"), (1003, "Word"), (1004, "wORD"), (None, rows[0][1]), (None, "quite alone here"), (3, rows[3][1]), (1005, "É é"), (1006, "é É")]
    rng.shuffle(rows)
    return rows


def test_components_equal_brute_force(spark):
    rows = sample(5)
    docs = spark.createDataFrame([(i, t, "c", 1) for i, t in rows], "doc_id long, text string, digest string, k int")
    got = M.components(docs, shingle=3, percent=85).select("doc_id", "n_shingles", "component_id", "kept").collect()
    assert sorted((tuple(r) for r in got), key=str) == brute(rows, 3, 85)


def test_keep_one_keeps_one_of_each_group(spark):
    rows = sample(6)
    docs = spark.createDataFrame([(i, t, "c", 1) for i, t in rows], "doc_id long, text string, digest string, k int")
    kept = [r.doc_id for r in M.keep_one(docs, shingle=3, percent=85).collect()]
    want = brute(rows, 3, 85)
    assert sorted({k for k, n, c, stays in want if stays and n}) == sorted(x for x in kept if x is not None and x < 1000 or x in (1003, 1005, 1006))
    assert {1000, 1001, 1002} <= set(kept)


def test_empty_table(spark):
    assert M.components(spark.createDataFrame([], "doc_id long, text string")).count() == 0


def test_signature_is_unbiased():
    rng = np.random.default_rng(1)
    keys = M.permutation_keys(500)
    pool = rng.integers(0, 1 << 62, 1500, np.int64).astype(np.uint64)
    a, b = M.signature(pool[:1000], keys), M.signature(pool[300:1300], keys)
    assert abs((a == b).mean() - 700 / 1300) < 0.06


def test_very_long_texts_and_planted_recall(spark):
    rng = random.Random(21)
    vocabulary = ["".join(rng.choice("abcdefghijkl") for _ in range(6)) for _ in range(5000)]
    rows, pairs = [], 0
    for n in range(250):
        words = [rng.choice(vocabulary) for _ in range(30_000 if n == 0 else 220)]
        other = list(words)
        for _ in range(max(1, len(words) // 80)):
            other[rng.randrange(len(other))] = rng.choice(vocabulary)
        a, b = shingles(" ".join(words), 3), shingles(" ".join(other), 3)
        linked = 100 * len(a & b) >= 85 * len(a | b)
        pairs += linked
        rows += [(2 * n, " ".join(words), linked), (2 * n + 1, " ".join(other), linked)]
    docs = spark.createDataFrame([(i, t) for i, t, _ in rows], "doc_id long, text string")
    got = {r.doc_id: r.component_id for r in M.components(docs, shingle=3, percent=85).collect()}
    assert pairs > 100 and got == {i: i - i % 2 if linked else i for i, _, linked in rows}
