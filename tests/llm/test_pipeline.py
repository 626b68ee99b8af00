"""Each stage on the smallest corpus against the plain version of its operator."""

import hashlib
import zlib
from collections import Counter, defaultdict

import numpy as np
from twosite import _tokenizer_assets as vocabularies
from tokenizers import Tokenizer

import corpus_pipeline
from tests.llm import test_line_alignment, test_minmax_dedup, test_suffix_repeats
from twosite.llm.common import cut, table

SF = "/root/testdata/sf0.001"


def test_stages_one_by_one(spark):
    docs = table(spark, SF, "documents")
    columns = docs.schema
    labels = {r.doc_id: r.quality for r in table(spark, SF, "labels").collect()}
    stages = dict(corpus_pipeline.STAGES)
    assert list(stages) == ["quality_classifier", "line_dedup", "near_dedup", "passage_dedup", "packing"]

    good = cut(stages["quality_classifier"](spark, docs, SF))
    kept = {r.doc_id for r in good.collect()}
    right = np.mean([(i in kept) == (q == 1) for i, q in labels.items()])
    assert good.schema == columns and right > 0.95

    rows = [(r.doc_id, r.text) for r in good.collect()]
    lines = cut(stages["line_dedup"](spark, good, SF))
    before = Counter(rows)
    want = Counter()
    for i, t in test_line_alignment.brute(rows):
        if before[i, t] or (t or "").strip(" \t\n\x0b\f\r"):
            want[i, t] += 1
    assert lines.schema == columns and Counter((r.doc_id, r.text) for r in lines.collect()) == want
    assert all(r.n_chars == len(r.text) for r in lines.collect())

    rows = [(r.doc_id, r.text) for r in lines.collect()]
    near = cut(stages["near_dedup"](spark, lines, SF))
    stays = {k for k, n, _, keep in test_minmax_dedup.brute(rows, 5, 80) if keep or not n}
    assert near.schema == columns and sorted(r.doc_id for r in near.collect()) == sorted(stays)

    rows = [(r.doc_id, (r.text or "").encode()) for r in near.collect()]
    passages = cut(stages["passage_dedup"](spark, near, SF))
    plain = {k: sha for k, _, _, _, sha in test_suffix_repeats.brute(rows, corpus_pipeline.PASSAGE_BYTES)}
    out = {r.doc_id: (r.text or "") for r in passages.collect()}
    assert passages.schema == columns and set(out) == {i for i, _ in rows}
    same = sum(hashlib.sha256(t.encode()).hexdigest() == plain[i] for i, t in out.items())
    assert same >= 0.98 * len(out)  # the others keep characters whole that a span covers in part

    library = Tokenizer.from_file(vocabularies.path("word_bpe_49k.json"))
    library.encode_special_tokens = True
    by_doc, fill = defaultdict(list), Counter()
    for p in stages["packing"](spark, passages, SF).collect():
        by_doc[p.doc_id].append(p)
        fill[p.sequence_id] += p.length
    for i, text in out.items():
        ids = np.array([*library.encode(text, add_special_tokens=False).ids, 2], "<u4").tobytes()
        parts = sorted(by_doc[i], key=lambda p: p.start)
        assert sum(p.length for p in parts) * 4 == len(ids)
        assert all(p.ids_crc32 == zlib.crc32(ids[4 * p.start : 4 * (p.start + p.length)]) for p in parts)
    assert all(n <= 4096 and n & (n - 1) == 0 for n in fill.values())


def test_whole_run_on_odd_rows(spark, tmp_path):
    rows = [(1, None, None, None, None), (2, "", "en", "s", 0), (3, "word " * 3000, "en", "s", 15000), (None, "a text of a few words only", "en", "s", 5), (1, "again the same id", None, "s", 9), (4, "plain words " * 40, "en", None, 1)]
    docs = spark.createDataFrame(rows * 2, table(spark, SF, "documents").schema)
    docs.write.parquet(f"{tmp_path}/documents.parquet")
    spark.createDataFrame([(4, 1, 0), (3, 0, 0)], "doc_id long, quality int, toxic int").write.parquet(f"{tmp_path}/labels.parquet")
    assert corpus_pipeline.run(spark, str(tmp_path)).count() >= 0
    empty = docs.limit(0)
    for _, stage in corpus_pipeline.STAGES:
        out = stage(spark, empty, str(tmp_path))
        assert out.count() == 0
