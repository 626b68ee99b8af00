"""Packing of token sequences by the sum-of-squares rule (Csirik et al., 2006).

Documents come online. N(h) counts the open windows filled to level h; a document goes where the sum of all N(h) squared becomes least: into a window at some
level that still has room, or into a new window. The counts lie in an array over the levels, so a placement looks at each level once and at no window.
Documents longer than a window are first cut into full windows and a rest.

Each input partition packs its own rows, so nothing is shuffled and a lost task repeats its own work with the same result. What is open at a
partition's end is laid end to end and cut into full windows; the rest of less than one window becomes sequences whose lengths are
powers of two (the set bits of its length), which need no padding. So no sequence holds padding.

Defined results: null and empty texts have the closing id only; repeated rows are packed each on its own; a partition without rows gives none;
windows are a power of two long; a text without limit of length is cut into as many full windows as it takes.
"""

from __future__ import annotations

import os
import re
import zlib

import numpy as np
import pyarrow as pa
from pyspark import TaskContext
from pyspark.sql import DataFrame, SparkSession
from pyspark.sql import functions as F

from twosite.llm.bpe_transducer import WHITE_SPACE, compile_plain
from twosite.llm.common import KEPT, freed, table, texts_of

WINDOW = 4096
CLOSING_ID = 2
#: Fixed value: the pattern by which the vocabulary splits lower-case text, with letters, the most frequent kind, first.
PIECES = r"\p{L}+|'s|'t|'re|'ve|'m|'ll|'d|\p{N}|[^\s\p{L}\p{N}]+"
#: Pieces whose ids a worker keeps; the cache starts anew beyond it, which changes no result.
PIECES_KEPT = 1_200_000
#: Texts whose new pieces are learnt together.
TEXTS_AT_ONCE = 64
#: Sequence numbers of one partition; partitions count in steps of it.
SPAN = 1 << 34


class WordTokenizer:
    """Ids by the `tokenizers` library for a vocabulary that drops white space, lower-cases and marks the last token of each piece.

    A text's ids are those of its pieces, so they are kept by piece. New pieces are encoded in one call with blanks between; the mark on a
    piece's last token tells them apart again. Words with characters for which cutting here is not
    known to be the same (beyond U+024F, numbers that are not digits, separators that only some call blanks) go to the library as they are.
    """

    END = "</w>"

    def __init__(self, path: str):
        os.environ.setdefault("TOKENIZERS_PARALLELISM", "false")  # a task has one core
        from tokenizers import Tokenizer
        from tokenizers.normalizers import Sequence
        from tokenizers.pre_tokenizers import ByteLevel, WhitespaceSplit
        from tokenizers.pre_tokenizers import Sequence as Chain

        self.library = Tokenizer.from_file(path)
        # The same vocabulary and merges for pieces that are already normal, lower-case and apart.
        self.bare = Tokenizer.from_file(path)
        self.bare.normalizer, self.bare.pre_tokenizer = Sequence([]), Chain([WhitespaceSplit(), ByteLevel(add_prefix_space=False, use_regex=False)])
        self.bare.encode_special_tokens = True
        self.library.encode_special_tokens = True
        self.find = re.compile(f"[^{WHITE_SPACE}]+").findall
        self.split = compile_plain(PIECES).findall
        self.plain = re.compile("[\x00-\x1b\x20-\xb1\xb4-\xb8\xba\xbb\xbf-\u012f\u0131-\u024f]*").fullmatch
        vocabulary = self.library.get_vocab()
        self.last = np.zeros(max(vocabulary.values()) + 1, bool)
        self.last[[i for token, i in vocabulary.items() if token.endswith(self.END)]] = True
        self.pieces: dict[str, bytes] = {}

    def _learn(self, pieces: list[str]) -> None:
        ids = np.array(self.bare.encode_batch_fast([" ".join(pieces)], add_special_tokens=False)[0].ids, "<u4")
        ends = np.flatnonzero(self.last[ids]) + 1
        if len(ends) != len(pieces):
            raise ValueError("the vocabulary does not mark the ends of pieces")
        raw, ends = ids.tobytes(), (4 * ends).tolist()
        self.pieces.update(zip(pieces, [raw[a:b] for a, b in zip([0, *ends], ends, strict=False)], strict=True))

    def _odd(self, word: str) -> str:
        """A word that goes to the library as it is, kept under a name that no piece has."""
        name = " " + word
        if name not in self.pieces:
            self.pieces[name] = np.array(self.library.encode(word, add_special_tokens=False).ids, "<u4").tobytes()
        return name

    def _cut_up(self, text: str) -> list[str]:
        if self.plain(text):
            return self.split(text.lower())
        out: list[str] = []
        for word in self.find(text):
            if self.plain(word):
                out += self.split(word.lower())
            else:
                out.append(self._odd(word))
        return out

    def packed_many(self, texts: list[str]) -> list[bytes]:
        """Ids of each text as little-endian unsigned 32-bit integers."""
        if len(self.pieces) > PIECES_KEPT:
            self.pieces.clear()
        found = [self._cut_up(t) for t in texts]
        if unknown := list(set().union(*found).difference(self.pieces)):
            self._learn(unknown)
        piece = self.pieces.__getitem__
        return [b"".join(map(piece, f)) for f in found]

    def packed(self, text: str) -> bytes:
        return self.packed_many([text])[0]


_LOADED: dict[str, WordTokenizer] = {}


def _forget() -> None:
    for tokenizer in _LOADED.values():
        tokenizer.pieces.clear()


KEPT["pieces"] = _forget


def loaded(path: str) -> WordTokenizer:
    if path not in _LOADED:
        _LOADED[path] = WordTokenizer(path)
    return _LOADED[path]


class SumOfSquares:
    """Level array of open windows. `place` gives the level to fill from; ties go to the fullest window."""

    def __init__(self, window: int = WINDOW):
        self.window = window
        self.counts = np.zeros(window + 1, np.int64)

    def place(self, length: int) -> int:
        """Level of the window that takes `length` (0: a new one); the counts change accordingly. A full window is closed."""
        counts, room = self.counts, self.window - length
        # Moving a window from h to h + length changes the sum by -2 N(h) + 1 + 2 N(h + length) + 1; a new window has no first part.
        change = counts[length:].copy()
        change[room] = 0  # reaching the full level opens nothing
        change *= 2
        change += 1
        change[room] -= 1
        change[1:] += 1 - 2 * counts[1 : room + 1]
        change[1:][counts[1 : room + 1] == 0] = np.iinfo(np.int64).max
        level = room - int(np.argmin(change[::-1]))
        if level:
            counts[level] -= 1
        if level + length < self.window:
            counts[level + length] += 1
        return level


def pack_partition(documents, window: int = WINDOW):
    """Yield (key, start, length, crc, total, sequence, offset) for an iterator of (key, packed ids). Sequences count from 0."""
    rule = SumOfSquares(window)
    open_at: dict[int, list[list]] = {}
    sequence = 0

    def closed(pieces):
        nonlocal sequence
        at = 0
        for key, start, ids, total in pieces:
            yield key, start, len(ids) // 4, zlib.crc32(ids), total, sequence, at
            at += len(ids) // 4
        sequence += 1

    for key, ids in documents:
        total = len(ids) // 4
        whole = total - total % window
        for start in range(0, whole, window):
            yield from closed([(key, start, ids[4 * start : 4 * (start + window)], total)])
        if whole == total:
            continue
        length = total - whole
        level = rule.place(length)
        pieces = open_at[level].pop() if level else []
        pieces.append((key, whole, ids[4 * whole :], total))
        if level + length == window:
            yield from closed(pieces)
        else:
            open_at.setdefault(level + length, []).append(pieces)

    # What is open: end to end, cut at full windows and then at the powers of two that make up the rest.
    queue = [p for level in sorted(open_at, reverse=True) for pieces in open_at[level] for p in pieces]
    left = sum(len(p[2]) // 4 for p in queue)
    batch, room = [], 0
    for key, start, ids, total in queue:
        while ids:
            if room == 0:
                room = window if left >= window else 1 << (left.bit_length() - 1)
            head, ids = ids[: 4 * room], ids[4 * room :]
            batch.append((key, start, head, total))
            n = len(head) // 4
            start, room, left = start + n, room - n, left - n
            if room == 0:
                yield from closed(batch)
                batch = []


def pack(docs: DataFrame, tokenizer_path: str, window: int = WINDOW, id_col: str = "doc_id", text_col: str = "text") -> DataFrame:
    """One row per piece of a document: id, start, length, ids_crc32, doc_tokens, sequence_id, offset."""

    def run(batches):
        tokenizer, closing = loaded(tokenizer_path), CLOSING_ID.to_bytes(4, "little")
        base = TaskContext.get().partitionId() * SPAN

        key_type = pa.null()

        def documents():
            nonlocal key_type
            for batch in batches:
                key_type = batch.column(0).type
                ids, texts = batch.column(0).to_pylist(), texts_of(batch.column(1))
                for at in range(0, len(ids), TEXTS_AT_ONCE):
                    yield from zip(ids[at : at + TEXTS_AT_ONCE], [p + closing for p in tokenizer.packed_many(texts[at : at + TEXTS_AT_ONCE])], strict=True)

        rows, names = [], ["id", "start", "length", "ids_crc32", "doc_tokens", "sequence_id", "offset"]

        def batch_of(rows):
            columns = list(zip(*rows, strict=True))
            return pa.RecordBatch.from_arrays([pa.array(columns[0], key_type), *[pa.array(c, pa.int64()) for c in columns[1:5]], pa.array([base + s for s in columns[5]], pa.int64()), pa.array(columns[6], pa.int64())], names=names)

        for row in pack_partition(documents(), window):
            rows.append(row)
            if len(rows) == 8192:
                yield batch_of(rows)
                rows = []
        if rows:
            yield batch_of(rows)

    kind = docs.schema[id_col].dataType.simpleString()
    rows = docs.select(F.col(id_col).alias("id"), F.col(text_col).cast("binary").alias("text"))
    return rows.mapInArrow(freed(run, "pieces"), f"id {kind}, start long, length long, ids_crc32 long, doc_tokens long, sequence_id long, offset long").withColumnRenamed("id", id_col)


def op7_sum_of_squares(spark: SparkSession, sf_dir: str) -> DataFrame:
    """Packing of every document under the word vocabulary of 49k tokens."""
    from twosite import _tokenizer_assets as vocabularies

    return pack(table(spark, sf_dir, "documents"), vocabularies.path("word_bpe_49k.json"))
