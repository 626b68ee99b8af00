"""Quality classifier by gated-attention multiple-instance learning (Ilse et al., 2018).

A document is a bag of passages of `PASSAGE_WORDS` words. Each passage is described by shares of character classes, repetition and word lengths, and encoded by a small layer.
Gated attention, learnt from document labels alone, gives each passage its weight; the weighted mean of the encodings gives the score. Only the text is read.

The model is fitted on the driver, on a bounded sample of labelled rows: `TRAIN_DOCS` documents of each class at most, the whole text of each. The driver gets 80 bytes for
each of their passages. Scoring reads whole texts, in one pass without a shuffle, at any length of a text.

Defined results: null and empty texts are one empty passage and get a score; repeated rows get equal scores; documents without a label, with a null label or with a null id teach nothing;
without labels of both classes every score is the share of label 1, or 0.5; an empty table gives no rows.
"""

from __future__ import annotations

from dataclasses import dataclass
from operator import eq

import numpy as np
import pyarrow as pa
from pyspark.sql import Column, DataFrame, SparkSession
from pyspark.sql import functions as F

from twosite.llm.common import freed, slices, table, texts_of

PASSAGE_WORDS = 64
TRAIN_DOCS = 2000
HIDDEN, GATE, EPOCHS, RATE, DECAY = 16, 8, 120, 0.03, 1e-4

#: Character classes, each by its bytes; bytes beyond ASCII are class 0.
_CLASSES = (
    bytes(range(128, 256)), bytes(range(97, 123)), bytes(range(65, 91)), b"0123456789", b" \t\r\n\x0b\x0c", b".", b",;:", b"!", b"?", b"'\"`",
    b"#*$%&|<>", b"()[]{}", b"-_/\\", b"@=+~^", bytes(range(9)) + bytes(range(14, 32)) + b"\x7f",
)
_CLASS_OF = np.zeros(256, np.int64)
for _n, _chars in enumerate(_CLASSES):
    _CLASS_OF[np.frombuffer(_chars, np.uint8)] = _n
#: Class shares, distinct words, repeats of the last word, repeats of the last but one, word length, log of the word count.
FEATURES = len(_CLASSES) + 5


def passages(texts: list[str]) -> tuple[np.ndarray, np.ndarray]:
    """Features of all passages, and the number of passages of each text."""
    parts, sizes, shape = [], [], []
    for text in texts:
        words = text.split()
        starts = range(0, len(words), PASSAGE_WORDS) or (0,)
        for a in starts:
            w = words[a : a + PASSAGE_WORDS]
            n = len(w) or 1
            parts.append(" ".join(w).encode("utf-8", "replace"))
            shape.append((len(set(w)) / n, sum(map(eq, w, w[1:])) / n, sum(map(eq, w, w[2:])) / n, len(parts[-1]) / n / 10, np.log1p(len(w)) / 5))
        sizes.append(len(starts))
    lengths = np.array([len(p) for p in parts], np.int64)
    codes = _CLASS_OF[np.frombuffer(b"".join(parts), np.uint8)]
    at = np.repeat(np.arange(len(parts)) * len(_CLASSES), lengths)
    counts = np.bincount(at + codes, minlength=len(parts) * len(_CLASSES)).reshape(len(parts), len(_CLASSES))
    return np.hstack((np.sqrt(counts / np.maximum(lengths, 1)[:, None]), np.array(shape))), np.array(sizes, np.int64)


def _sigmoid(x):
    return 1 / (1 + np.exp(-np.clip(x, -40, 40)))


@dataclass
class AttentionModel:
    """Parameters of the encoder, the gated attention and the output; `prior` alone where there was nothing to learn."""

    weights: dict[str, np.ndarray] | None
    center: np.ndarray | None
    spread: np.ndarray | None
    prior: float = 0.5

    def _forward(self, x, sizes):
        p = self.weights
        starts = np.cumsum(sizes) - sizes
        h = np.tanh(x @ p["encode"] + p["shift"])
        t, s = np.tanh(h @ p["value"]), _sigmoid(h @ p["gate"])
        raw = (t * s) @ p["attend"]
        e = np.exp(raw - np.repeat(np.maximum.reduceat(raw, starts), sizes))
        a = e / np.repeat(np.add.reduceat(e, starts), sizes)
        z = np.add.reduceat(a[:, None] * h, starts)
        return starts, h, t, s, a, z, _sigmoid(z @ p["out"] + p["bias"])

    def score(self, x: np.ndarray, sizes: np.ndarray) -> np.ndarray:
        if self.weights is None:
            return np.full(len(sizes), self.prior)
        return self._forward((x - self.center) / self.spread, sizes)[-1]

    def attention(self, x: np.ndarray, sizes: np.ndarray) -> np.ndarray:
        """Weight of each passage in its document."""
        if self.weights is None:
            return 1 / np.repeat(sizes, sizes)
        return self._forward((x - self.center) / self.spread, sizes)[4]


def fit(x: np.ndarray, sizes: np.ndarray, labels: np.ndarray, epochs: int = EPOCHS, seed: int = 11) -> AttentionModel:
    """Adam on class-balanced cross entropy over whole bags."""
    if len(labels) == 0 or labels.min() == labels.max():
        return AttentionModel(None, None, None, float(labels.mean()) if len(labels) else 0.5)
    rng = np.random.default_rng(seed)
    center, spread = x.mean(0), x.std(0) + 1e-3
    draw = lambda *shape: rng.normal(0, shape[0] ** -0.5, shape)
    p = {"encode": draw(x.shape[1], HIDDEN), "shift": np.zeros(HIDDEN), "value": draw(HIDDEN, GATE), "gate": draw(HIDDEN, GATE), "attend": draw(GATE), "out": draw(HIDDEN), "bias": np.zeros(())}
    model = AttentionModel(p, center, spread)
    x = (x - center) / spread
    weight = np.where(labels == 1, 0.5 / labels.mean(), 0.5 / (1 - labels.mean())) / len(labels)
    first, second = ({k: np.zeros_like(v) for k, v in p.items()} for _ in range(2))
    for step in range(1, epochs + 1):
        starts, h, t, s, a, z, y = model._forward(x, sizes)
        error = (y - labels) * weight
        back = np.repeat(np.outer(error, p["out"]), sizes, axis=0)
        toward = (back * h).sum(1)
        raw = a * (toward - np.repeat(np.add.reduceat(a * toward, starts), sizes))
        gated = np.outer(raw, p["attend"])
        in_t, in_s = gated * s * (1 - t * t), gated * t * s * (1 - s)
        in_h = (a[:, None] * back + in_t @ p["value"].T + in_s @ p["gate"].T) * (1 - h * h)
        slope = {"encode": x.T @ in_h, "shift": in_h.sum(0), "value": h.T @ in_t, "gate": h.T @ in_s, "attend": (t * s).T @ raw, "out": z.T @ error, "bias": error.sum()}
        for k in p:
            g = slope[k] + DECAY * p[k]
            first[k] = 0.9 * first[k] + 0.1 * g
            second[k] = 0.99 * second[k] + 0.01 * g * g
            p[k] = p[k] - RATE * (first[k] / (1 - 0.9**step)) / (np.sqrt(second[k] / (1 - 0.99**step)) + 1e-8)
        model.weights = p
    return model


def is_held_out(doc_id: Column) -> Column:
    return F.coalesce(F.crc32(doc_id.cast("string")) % 3 == 1, F.lit(False))


def train(docs: DataFrame, labels: DataFrame, label_col: str = "quality", id_col: str = "doc_id", text_col: str = "text", train_docs: int = TRAIN_DOCS) -> AttentionModel:
    """Fit on labelled documents that are not held out; the sample is the least by hash of the id, so it is the same in every run."""
    known = labels.select(F.col(id_col).alias("id"), F.col(label_col).cast("int").alias("y")).where(F.col("id").isNotNull() & ~is_held_out(F.col("id")))
    known = known.groupBy("id").agg(F.min("y").alias("y"))
    halves = [known.where(F.col("y") == y).orderBy(F.xxhash64("id"), "id").limit(train_docs) for y in (0, 1)]
    # At most 2 * train_docs ids: of bounded size.
    rows = docs.select(F.col(id_col).alias("id"), F.col(text_col).cast("binary").alias("text")).join(F.broadcast(halves[0].unionByName(halves[1])), "id")

    def run(batches):
        for batch in batches:
            x = [passages([text])[0].astype(np.float32).tobytes() for text in texts_of(batch.column("text"))]
            yield pa.RecordBatch.from_arrays([batch.column("id"), batch.column("y"), pa.array(x, pa.binary())], names=["id", "y", "x"])

    kind = docs.schema[id_col].dataType.simpleString()
    bags = rows.mapInArrow(freed(run), f"id {kind}, y int, x binary").toArrow()
    order = np.argsort(np.asarray(bags["id"]), kind="stable")
    x = [np.frombuffer(v, np.float32).reshape(-1, FEATURES) for v in bags["x"].to_pylist()]
    x = [x[i] for i in order]
    labels_ = np.asarray(bags["y"], np.float64)[order]
    return fit(np.vstack(x).astype(np.float64) if x else np.empty((0, FEATURES)), np.array([len(v) for v in x], np.int64), labels_)


def score(docs: DataFrame, model: AttentionModel, id_col: str = "doc_id", text_col: str = "text") -> DataFrame:
    """The rows of `docs` as (id, held_out, score, predicted, row); row holds all columns."""

    def run(batches):
        for batch in batches:
            scores = [model.score(*passages(texts_of(part.column("text")))) for part in slices(batch, "text")]
            yield pa.RecordBatch.from_arrays([batch.column("id"), pa.array(np.concatenate(scores) if scores else (), pa.float64())], names=["id", "score"])

    kind = docs.schema[id_col].dataType.simpleString()
    rows = docs.select(F.col(id_col).alias("id"), F.col(text_col).cast("binary").alias("text"))
    found = rows.mapInArrow(freed(run), f"id {kind}, score double")
    return found.select(F.col("id").alias(id_col), is_held_out(F.col("id")).alias("held_out"), "score", (F.col("score") >= 0.5).cast("int").alias("predicted"))


def keep_good(docs: DataFrame, model: AttentionModel, text_col: str = "text") -> DataFrame:
    """The rows of `docs` whose text scores 0.5 or more."""
    kinds = ", ".join(f"`{f.name}` {f.dataType.simpleString()}" for f in docs.schema.fields)

    def run(batches):
        for batch in batches:
            for part in slices(batch, text_col):
                yield part.filter(pa.array(model.score(*passages(texts_of(part.column(text_col)))) >= 0.5))

    return docs.mapInArrow(freed(run), kinds)


def op1_attention(spark: SparkSession, sf_dir: str) -> DataFrame:
    """Quality score of every document."""
    docs = table(spark, sf_dir, "documents")
    return score(docs, train(docs, table(spark, sf_dir, "labels")))
