import random
import zlib

import numpy as np

from twosite.llm import attention_quality as A


def corpus(n=300):
    rng = random.Random(2)
    rows, labels = [], []
    for i in range(n):
        words = ["".join(rng.choice("abcdefg") for _ in range(rng.randrange(2, 8))) for _ in range(rng.randrange(20, 300))]
        good = rng.random() < 0.6
        if not good:
            at = rng.randrange(len(words))
            words[at : at + 80] = [w.upper() + "!!" for w in words[at : at + 80]] or ["BAD!!"]
        rows.append((i, " ".join(words), "x"))
        labels.append((i, int(good)))
    return rows, labels


def test_held_out_accuracy(spark):
    rows, labels = corpus()
    docs, marks = spark.createDataFrame(rows, "doc_id long, text string, id string"), spark.createDataFrame(labels, "doc_id long, quality int")
    out = {r.doc_id: r for r in A.score(docs, A.train(docs, marks)).collect()}
    assert len(out) == len(rows)
    held = [i for i, _ in labels if zlib.crc32(str(i).encode()) % 3 == 1]
    assert all(out[i].held_out == (i in set(held)) for i, _ in labels)
    right = np.mean([out[i].predicted == y for i, y in labels if out[i].held_out])
    assert right > 0.93


def test_edge_rows(spark):
    rows, labels = corpus(60)
    rows += [(1000, None, "x"), (1001, "", "x"), (None, "abc", "x"), (5, rows[5][1], "x"), (1002, "wort " * 50_000, "x")]
    docs, marks = spark.createDataFrame(rows, "doc_id long, text string, score string"), spark.createDataFrame(labels + [(2000, None), (None, 1)], "doc_id long, quality int")
    model = A.train(docs, marks)
    out = A.score(docs, model).collect()
    assert len(out) == len(rows) and all(0 <= r.score <= 1 for r in out)
    assert len({r.score for r in out if r.doc_id == 5}) == 1
    assert len({r.score for r in out if r.doc_id in (1000, 1001)}) == 1
    assert set(A.keep_good(docs, model).columns) == set(docs.columns)
    empty = spark.createDataFrame([], docs.schema)
    assert A.score(empty, model).count() == 0
    assert A.train(docs, marks.where("quality = 1")).weights is None


def test_attention_sums_to_one():
    x, sizes = A.passages(["a b c " * 100, "", "D E!!"])
    model = A.fit(x, sizes, np.array([1.0, 1.0, 0.0]), epochs=5)
    a = model.attention(x, sizes)
    assert np.allclose(np.add.reduceat(a, np.cumsum(sizes) - sizes), 1)
