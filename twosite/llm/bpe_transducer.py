"""Byte-level BPE encoding and decoding by a lazily determinised finite-state transducer.

A rank file gives the merges. The encoder reads bytes left to right. For a prefix of the input its BPE encoding ends
in exactly one token, and a token may follow another one exactly if encoding their two byte strings together gives the
two back (Berglund and van der Merwe, 2023, on the pairwise structure of BPE). A state of the transducer
holds what later bytes can still depend on: the longest suffix read that is a proper prefix of a token, and
the encodings of all prefixes that end inside it, less what they have in common. What they have in common is settled
and is emitted at once, so the lookahead is bounded by the longest token. States and arcs are made when first met and kept.

Defined results: null or empty text gives no tokens; any text that UTF-8 can express round-trips; very long matches of the
split pattern take time in proportion to their length. A rank file must hold all 256 single bytes; one that lacks some is refused when it is read.
"""

from __future__ import annotations

import base64
import hashlib
import re
import sys
import unicodedata
from collections.abc import Iterable, Iterator
from itertools import islice

import pyarrow as pa
from pyspark.sql import DataFrame, SparkSession
from pyspark.sql import functions as F

from twosite.llm.common import KEPT, freed, table, texts_of

#: Words whose ids a worker keeps; the cache starts anew beyond it, which changes no result.
WORDS_KEPT = 900_000
#: States that a worker keeps. Beyond it, bytes without an arc are followed without making states.
STATES_KEPT = 80_000
#: Pairs of tokens whose verdict a worker keeps; they start anew beyond it, which changes no result.
PAIRS_KEPT = 1_000_000


def read_ranks(path: str) -> dict[bytes, int]:
    """Rank file: a base64 token and its rank on each line."""
    with open(path, "rb") as lines:
        ranks = {base64.b64decode(token): int(rank) for token, rank in (line.split() for line in lines if line.strip())}
    if lacking := [b for b in range(256) if bytes((b,)) not in ranks]:
        raise ValueError(f"{path} lacks the single bytes {lacking[:8]}")
    return ranks


class MergeTransducer:
    """Sequential transducer from bytes to token ids for one rank table."""

    def __init__(self, ranks: dict[bytes, int]):
        self.ranks = ranks
        self.spelled = {rank: token for token, rank in ranks.items()}
        self.starts = {token[:n] for token in ranks for n in range(1, len(token))}
        self.pairs: dict[tuple[int, int], bool] = {}
        root = (b"", -1, ((),))
        self.states = [root]
        self.number = {root: 0}
        self.arcs: dict[int, tuple[int, tuple[int, ...]]] = {}

    def merge_all(self, piece: bytes) -> list[int]:
        """Plain merging by lowest rank; used on the bytes of one or two tokens to compile arcs."""
        parts = [piece[i : i + 1] for i in range(len(piece))]
        ranks = self.ranks
        while len(parts) > 1:
            best = min(range(len(parts) - 1), key=lambda i: ranks.get(parts[i] + parts[i + 1], sys.maxsize))
            if parts[best] + parts[best + 1] not in ranks:
                break
            parts[best : best + 2] = [parts[best] + parts[best + 1]]
        return [ranks[p] for p in parts]

    def may_follow(self, left: int, right: int) -> bool:
        """Whether an encoding may hold `right` just after `left` (-1: at the start)."""
        key = (left, right)
        known = self.pairs.get(key)
        if known is None:
            if left < 0:
                known = self.merge_all(self.spelled[right]) == [right]
            else:
                known = self.merge_all(self.spelled[left] + self.spelled[right]) == [left, right]
            if len(self.pairs) >= PAIRS_KEPT:
                self.pairs.clear()
            self.pairs[key] = known
        return known

    def _arc(self, state: int, byte: int) -> tuple[int, tuple[int, ...]]:
        """Determinise one arc. A state: open suffix, last settled token, open encodings at each position of the suffix."""
        suffix, settled, chains = self.states[state]
        grown = suffix + bytes((byte,))
        here = None
        for n in range(len(grown), 0, -1):
            token = self.ranks.get(grown[-n:])
            if token is None:
                continue
            before = chains[len(grown) - n]
            if self.may_follow(before[-1] if before else settled, token):
                here = (*before, token)
                break
        if here is None:
            raise ValueError(f"no token ends in byte {byte}; the ranks lack single bytes")
        chains = (*chains, here)
        keep = 0
        for n in range(len(grown), 0, -1):
            if grown[-n:] in self.starts:
                keep = n
                break
        chains = chains[len(chains) - 1 - keep :]
        first, last = min(chains), max(chains)
        done = 0
        while done < min(len(first), len(last)) and first[done] == last[done]:
            done += 1
        out = first[:done]
        target = (grown[len(grown) - keep :], out[-1] if out else settled, tuple(c[done:] for c in chains))
        number = self.number.get(target)
        if number is None:
            number = self.number[target] = len(self.states)
            self.states.append(target)
        self.arcs[state << 8 | byte] = found = (number, out)
        return found

    def encode(self, piece: bytes) -> list[int]:
        """Ids of one match of the split pattern. A match that is itself a token is that token."""
        whole = self.ranks.get(piece)
        if whole is not None:
            return [whole]
        out: list[int] = []
        arcs, state = self.arcs, 0
        for i, byte in enumerate(piece):
            arc = arcs.get(state << 8 | byte)
            if arc is None:
                if len(self.states) >= STATES_KEPT:
                    return out + self._follow(state, piece, i)
                arc = self._arc(state, byte)
            state, settled = arc
            if settled:
                out += settled
        return out + list(self.states[state][2][-1]) if piece else out

    def _follow(self, state: int, piece: bytes, at: int) -> list[int]:
        """Tokens after those that the path to `state` has emitted, for a piece read up to `at`: the same steps without states."""
        suffix, settled, chains = self.states[state]
        ranks, pairs, starts = self.ranks, self.pairs, self.starts
        base = at - len(suffix)
        ends = [c[-1] if c else settled for c in chains]  # last token of the encoding that ends at base + i
        sizes = [0] * len(chains)
        opened = base
        for i in range(at + 1, len(piece) + 1):
            for start in range(opened, i):
                token = ranks.get(piece[start:i])
                if token is not None:
                    fits = pairs.get((ends[start - base], token))
                    if fits or fits is None and self.may_follow(ends[start - base], token):
                        ends.append(token)
                        sizes.append(i - start)
                        break
            while opened < i and piece[opened:i] not in starts:
                opened += 1
        out, i = [], len(piece) - base
        while i >= len(chains):
            out.append(ends[i])
            i -= sizes[i]
        return [*chains[i], *reversed(out)]


def category_class(initial: str) -> str:
    """Character-class body of all code points whose general category begins with `initial`."""
    spans, start = [], None
    for code in range(sys.maxunicode + 2):
        inside = code <= sys.maxunicode and unicodedata.category(chr(code)).startswith(initial)
        if inside and start is None:
            start = code
        elif not inside and start is not None:
            spans.append(f"\\U{start:08x}-\\U{code - 1:08x}" if code - 1 > start else f"\\U{start:08x}")
            start = None
    return "".join(spans)


#: Unicode's White_Space.
WHITE_SPACE = "\\t-\\r \\x85\\xa0\\u1680\\u2000-\\u200a\\u2028\\u2029\\u202f\\u205f\\u3000"


def compile_pattern(pattern: str) -> re.Pattern:
    """Compile a split pattern that uses \\p{L}, \\p{N}, \\s and \\S, with the meaning that Unicode gives them."""
    return re.compile(_spelled(pattern, {"\\p{L}": category_class("L"), "\\p{N}": category_class("N"), "\\s": WHITE_SPACE}))


def _spelled(pattern: str, classes: dict[str, str]) -> str:
    out, inside, i = [], False, 0
    while i < len(pattern):
        for name, body in classes.items():
            if pattern.startswith(name, i):
                out.append(body if inside else f"[{body}]")
                i += len(name)
                break
        else:
            if pattern.startswith("\\S", i):
                out.append(f"[^{classes['\\s']}]")
                i += 2
                continue
            inside = pattern[i] == "[" or inside and pattern[i] != "]"
            out.append(pattern[i])
            i += 1
    return "".join(out)


#: Texts of these characters only: among them letters, digits and blanks are the same to Python's classes and to Unicode's.
PLAIN = re.compile("[\x00-\x1b\x20-\xb1\xb4-\xb8\xba\xbb\xbf-\u024f]*")


def compile_plain(pattern: str) -> re.Pattern | None:
    """The pattern for `PLAIN` texts in Python's own classes, which match faster; None where it has a bracket that they cannot spell."""
    out = pattern.replace("[^\\s\\p{L}\\p{N}]", "(?:[^\\s\\w]|_)")
    if "[" in out.replace("[^\\s\\w]", ""):
        return None
    return re.compile(out.replace("\\p{L}", "[^\\W\\d_]").replace("\\p{N}", "\\d"))


class Utf8Stream:
    """Incremental UTF-8 decoder: feeds of bytes in, text out; an unfinished sequence waits for the next feed.

    The state is the number of continuation bytes still due with the bytes held; only the last three bytes
    of a feed decide it, so all before them is decoded at once. Malformed bytes become U+FFFD.
    """

    def __init__(self) -> None:
        self.held = b""

    @staticmethod
    def _open(data: bytes) -> int:
        """Bytes at the end that begin a sequence and do not finish it."""
        for back in range(1, min(3, len(data)) + 1):
            byte = data[-back]
            if byte < 0x80:
                return 0
            if byte >= 0xC0:
                due = 2 if byte < 0xE0 else 3 if byte < 0xF0 else 4
                return back if back < due else 0
        return 0

    def feed(self, data: bytes) -> str:
        data = self.held + data
        n = self._open(data)
        self.held = data[len(data) - n :] if n else b""
        return data[: len(data) - n].decode("utf-8", "replace")

    def close(self) -> str:
        held, self.held = self.held, b""
        return held.decode("utf-8", "replace")


class ByteBpe:
    """Encoder and decoder for whole texts."""

    def __init__(self, rank_path: str, pattern: str):
        self.machine = MergeTransducer(read_ranks(rank_path))
        self.exact = compile_pattern(pattern).findall
        plain = compile_plain(pattern)
        self.plain = plain.findall if plain else self.exact
        self.words: dict[str, bytes] = {}

    def encode_packed(self, text: str) -> bytes:
        """Ids of `text` as little-endian unsigned 32-bit integers."""
        words = self.words
        pieces = self.plain(text) if PLAIN.fullmatch(text) else self.exact(text)
        try:
            return b"".join(map(words.__getitem__, pieces))
        except KeyError:
            if len(words) > WORDS_KEPT:
                words.clear()
            local: dict[str, bytes] = {}
            for piece in set(pieces):
                packed = words.get(piece)
                if packed is None:
                    packed = b"".join(i.to_bytes(4, "little") for i in self.machine.encode(piece.encode("utf-8", "replace")))
                    if len(piece) <= 64:
                        words[piece] = packed
                local[piece] = packed
            return b"".join(map(local.__getitem__, pieces))

    def encode(self, text: str) -> list[int]:
        return memoryview(self.encode_packed(text)).cast("I").tolist()

    def decode_stream(self, ids: Iterable[int], chunk: int = 4096) -> Iterator[str]:
        """Text of ids, chunk by chunk; characters that span tokens or chunks come out whole."""
        stream, spelled, ids = Utf8Stream(), self.machine.spelled, iter(ids)
        while part := [spelled[i] for i in islice(ids, chunk)]:
            yield stream.feed(b"".join(part))
        yield stream.close()

    def decode(self, ids: Iterable[int]) -> str:
        return "".join(self.decode_stream(ids))


_LOADED: dict[tuple[str, str], ByteBpe] = {}


def _forget() -> None:
    _LOADED.clear()


KEPT["words"] = _forget


def loaded(rank_path: str, pattern: str) -> ByteBpe:
    """The worker's encoder for a rank file."""
    if (rank_path, pattern) not in _LOADED:
        _LOADED[rank_path, pattern] = ByteBpe(rank_path, pattern)
    return _LOADED[rank_path, pattern]


def encode_texts(docs: DataFrame, rank_path: str, pattern: str, id_col: str = "doc_id", text_col: str = "text") -> DataFrame:
    """One row per document: id, token ids and the text that their streaming decode gives. Null text has no ids and decodes to ''."""

    def run(batches):
        bpe = loaded(rank_path, pattern)
        for batch in batches:
            packed = [bpe.encode_packed(t) for t in texts_of(batch.column(1))]
            ids = [memoryview(p).cast("I").tolist() for p in packed]
            yield pa.RecordBatch.from_arrays([batch.column(0), pa.array(ids, pa.list_(pa.int32())), pa.array([bpe.decode(i) for i in ids], pa.string())], names=["id", "ids", "decoded"])

    kind = docs.schema[id_col].dataType.simpleString()
    return docs.select(F.col(id_col).alias("id"), F.col(text_col).cast("binary").alias("text")).mapInArrow(freed(run, "words"), f"id {kind}, ids array<int>, decoded string").withColumnRenamed("id", id_col)


def digest_texts(docs: DataFrame, rank_path: str, pattern: str, id_col: str = "doc_id", text_col: str = "text") -> DataFrame:
    """Counts and digests of `encode_texts` without shipping the ids: the ids stay in the worker that made them."""

    def run(batches):
        bpe = loaded(rank_path, pattern)
        for batch in batches:
            counts, ids_sha, text_sha = [], [], []
            for text in texts_of(batch.column(1)):
                packed = bpe.encode_packed(text)
                ids = memoryview(packed).cast("I")
                counts.append(len(ids))
                ids_sha.append(hashlib.sha256(packed).hexdigest())
                back = hashlib.sha256()
                for part in bpe.decode_stream(ids):
                    back.update(part.encode("utf-8"))
                text_sha.append(back.hexdigest())
            yield pa.RecordBatch.from_arrays([batch.column(0), pa.array(counts, pa.int64()), pa.array(ids_sha, pa.string()), pa.array(text_sha, pa.string())], names=["id", "n_tokens", "ids_sha256", "decoded_sha256"])

    kind = docs.schema[id_col].dataType.simpleString()
    rows = docs.select(F.col(id_col).alias("id"), F.col(text_col).cast("binary").alias("text"))
    return rows.mapInArrow(freed(run, "words"), f"id {kind}, n_tokens long, ids_sha256 string, decoded_sha256 string").withColumnRenamed("id", id_col)


def op4_bpe_transducer(spark: SparkSession, sf_dir: str) -> DataFrame:
    """Token counts and digests of every document under the byte-level vocabulary of 50k tokens."""
    from twosite import _tokenizer_assets as vocabularies

    return digest_texts(table(spark, sf_dir, "documents"), vocabularies.path("byte_bpe_50k.tiktoken"), vocabularies.PATTERN)
