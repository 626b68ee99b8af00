"""Removal of long repeated byte strings by a common-prefix interval tree over an enhanced suffix array.

A repeat is a string of `length` bytes that starts at two or more places of the corpus. A suffix array over all bytes of a large corpus
cannot be held by one machine, so it is sparse and in shards, without loss: of each window of `length` bytes, the k-gram with the
least hash (the leftmost, if several) is its anchor (winnowing: Schleimer et al., 2003). Equal windows have equal anchors at
equal places, so the occurrences of one anchor, each with the bytes around it that its windows cover (its segment), hold every repeat among them.

1. Each document emits its segments as anchor, digest and place, without text.
2. Anchors that occur once drop out. Equal segments are counted by digest; if two are equal, every byte of both is repeated.
3. An anchor with different segments gets an enhanced suffix array: one text per distinct segment, the suffixes from the anchor on in order, with their common prefixes.
   A stack scan walks its interval tree. Each interval tells how far its suffixes agree to the right; inside it, the texts left of the anchor are put
   in order too. Where they differ, the repeat is left-maximal: each interval gives groups of occurrences, all of them, with left and right extent.
4. The extents go back to all occurrences by digest, and documents merge their spans.

An anchor with more than `GROUP_LIMIT` distinct segments is split first, so that no task holds the group. Windows are dealt to bands by how far they reach to the
right of the anchor. All windows of a band cover its core, so equal windows have equal cores: the part of a segment that a band covers (its piece) goes to the group
of its core, equal pieces are told by digest, and the distinct ones take step 3. A group that is still too large is split again into narrower bands, down to single
windows, which are their own core. A passage that many texts share is thus one piece but for its edges, and a segment makes a few rows, not one for each window.
Such anchors are told by a filter of fixed size; what it lets through besides is split too, which changes no result.

Defined results: null text is empty; texts shorter than `length` hold no repeat; overlapping occurrences count, within a document too;
repeated rows (same id and text) are copies of each other; a null id is an id like others; columns of any name pass through `remove_repeats`.
"""

from __future__ import annotations

import hashlib

import numpy as np
import pyarrow as pa
import xxhash
from pyspark.sql import DataFrame, SparkSession
from pyspark.sql import functions as F

from twosite.llm.common import cut, drop_cut, freed, settle, slices, table
from twosite.llm.thinning import may_hold, settled, thin

LENGTH = 400
#: A passage: repeated strings of so many bytes that cover over so many words in a row. Prose of over 50 words takes 280 bytes and more, but often under `LENGTH`.
PASSAGE, PASSAGE_WORDS = 280, 50
#: Bytes of a k-gram: a power of two.
GRAM = 64
#: Bytes taken at once; the places inside a block fit the low bits of a hash.
BLOCK, PLACE_BITS = 1 << 19, 20
#: Distinct segments of an anchor that one task sorts: under 1 MB of text.
GROUP_LIMIT = 1_000
#: Windows in a band, split by split. The last is 1: its pieces are single windows.
BANDS = (32, 4, 1)

_MULTIPLIER = 0x9E3779B97F4A7C15


def gram_hashes(data: np.ndarray) -> np.ndarray:
    """Mixed polynomial hash of each k-gram, by doubling."""
    h, power, step = data.astype(np.uint64) + np.uint64(1), _MULTIPLIER, 1
    while step < GRAM:
        h = h[:-step] * np.uint64(power) + h[step:]
        power, step = power * power & (1 << 64) - 1, 2 * step
    h ^= h >> np.uint64(31)
    h *= np.uint64(0xD6E8FEB86659FD93)
    return h ^ h >> np.uint64(32)


def segments(data: bytes, length: int = LENGTH) -> tuple[np.ndarray, np.ndarray, np.ndarray, np.ndarray]:
    """Anchors of a text: hash, place, first window start, last window start. Every window belongs to exactly one."""
    found = []
    raw = np.frombuffer(data, np.uint8)
    low = np.uint64((1 << PLACE_BITS) - 1)
    for at in range(0, max(0, len(data) - length + 1), BLOCK):
        h = gram_hashes(raw[at : at + BLOCK + length - 1])
        least = h & ~low | np.arange(len(h), dtype=np.uint64)
        span, wide = 1, length - GRAM + 1
        while 2 * span <= wide:
            least = np.minimum(least[:-span], least[span:])
            span *= 2
        if wide > span:
            least = np.minimum(least[: -(wide - span)], least[wide - span :])
        place = (least & low).astype(np.int64)
        first = np.concatenate(([0], np.flatnonzero(place[1:] != place[:-1]) + 1))
        last = np.concatenate((first[1:] - 1, [len(place) - 1]))
        found.append((h[place[first]].view(np.int64), place[first] + at, first + at, last + at))
    if not found:
        none = np.empty(0, np.int64)
        return none, none, none, none
    return tuple(np.concatenate(x) for x in zip(*found, strict=True))


def common(a: bytes, b: bytes) -> int:
    """Length of the common prefix."""
    n = min(len(a), len(b))
    if a[:n] == b[:n]:
        return n
    low, high = 0, n
    while low + 1 < high:
        mid = (low + high) // 2
        if a[low:mid] == b[low:mid]:
            low = mid
        else:
            high = mid
    return low


def prefix_intervals(lcp: list[int]):
    """Stack scan of an LCP array (lcp[i]: of suffixes i and i + 1). Yields (common prefix, first, last) of each interval, inner ones first."""
    stack: list[tuple[int, int]] = []
    for i in range(len(lcp) + 1):
        value, first = (lcp[i] if i < len(lcp) else -1), i
        while stack and stack[-1][0] > value:
            height, first = stack.pop()
            yield height, first, i
        if value >= 0 and (not stack or stack[-1][0] < value):
            stack.append((value, first))


def maximal_repeats(texts: list[bytes], anchors: list[int], length: int = LENGTH):
    """Repeat groups of texts aligned at an anchor. Yields (right extent, [(text, left extent), ...]): every text of a group agrees with another one of
    it on that many bytes left and right of the anchor, `length` in all at least, and with none on more to the left at this right extent."""
    right = [t[a:] for t, a in zip(texts, anchors, strict=True)]
    left = [t[:a][::-1] for t, a in zip(texts, anchors, strict=True)]
    order = sorted(range(len(texts)), key=right.__getitem__)
    lcp = [common(right[a], right[b]) for a, b in zip(order, order[1:], strict=False)]
    rank = None
    for extent, first, last in prefix_intervals(lcp):
        if extent < GRAM:
            continue
        members = order[first : last + 1]
        if len(members) > 2:
            if rank is None:
                rank = [0] * len(texts)
                for place, x in enumerate(sorted(range(len(texts)), key=left.__getitem__)):
                    rank[x] = place
            members = sorted(members, key=rank.__getitem__)
        agree = [common(left[a], left[b]) for a, b in zip(members, members[1:], strict=False)]
        group = [(x, best) for i, x in enumerate(members) if (best := max(agree[i - 1] if i else -1, agree[i] if i < len(agree) else -1)) + extent >= length]
        if group:
            yield extent, group


def merged(spans) -> list[tuple[int, int]]:
    """Union of half-open spans."""
    out: list[list[int]] = []
    for a, b in sorted(spans):
        if out and a <= out[-1][1]:
            out[-1][1] = max(b, out[-1][1])
        else:
            out.append([a, b])
    return [(a, b) for a, b in out]


def _bytes_of(value) -> bytes:
    return b"" if value is None else value


def _keyed(docs: DataFrame, id_col: str, text_col: str) -> DataFrame:
    """Rows as id, k, text, rest: all columns but the text. k tells texts and ids apart; rows with the same id and text share it."""
    rest = [F.col(f"`{c}`") for c in docs.columns if c != text_col]
    return docs.select(F.col(id_col).alias("id"), F.xxhash64(F.col(text_col).cast("binary"), F.col(id_col)).alias("k"), F.col(text_col).cast("binary").alias("text"), F.struct(*rest).alias("rest"))


def _emit_segments(length: int):
    """Marks of each document: anchor, digest, id, k, pos, lead, size, times, extent. Equal segments in a row, as a text with a short period has
    them, are one mark: `times` of them over `extent` bytes."""

    def run(batches):
        for batch in batches:
            ids, ks, texts = batch.column(0), batch.column(1).to_numpy(), batch.column(2)
            rows, parts, held = [], [], 0
            for i in range(batch.num_rows):
                data = _bytes_of(texts[i].as_py())
                if len(data) < length:
                    continue
                anchor, place, first, last = segments(data, length)
                view, digest = memoryview(data), xxhash.xxh3_64_intdigest
                digests = np.array([digest(view[a : b + length]) for a, b in zip(first.tolist(), last.tolist(), strict=True)], np.uint64).view(np.int64)
                new = np.flatnonzero(np.concatenate(([True], (anchor[1:] != anchor[:-1]) | (digests[1:] != digests[:-1]))))
                end = np.concatenate((new[1:], [len(anchor)]))
                parts.append((anchor[new], digests[new], first[new], (place - first)[new], (last - first)[new] + length, end - new, last[end - 1] - first[new] + length))
                rows.append(i)
                held += len(new)
                if held > 200_000:
                    yield _segment_batch(ids, ks, rows, parts)
                    rows, parts, held = [], [], 0
            if rows:
                yield _segment_batch(ids, ks, rows, parts)

    return run


def _segment_batch(ids, ks, rows, parts):
    at = np.repeat(rows, [len(p[0]) for p in parts])
    anchor, digest, *small = (np.concatenate(x) for x in zip(*parts, strict=True))
    return pa.RecordBatch.from_arrays(
        [pa.array(anchor), pa.array(digest), ids.take(pa.array(at)), pa.array(ks[at]), *[pa.array(x.astype(np.int32)) for x in small]],
        names=["anchor", "digest", "id", "k", "pos", "lead", "size", "times", "extent"],
    )


def _slice_segments(batches):
    """Texts of wanted segments, out of their documents."""
    for batch in batches:
        want, texts = batch.column(0).to_pylist(), batch.column(1)
        rows, held = [], 0
        for i, items in enumerate(want):
            data = _bytes_of(texts[i].as_py())
            for x in items:
                rows.append((x["anchor"], x["digest"], x["lead"], data[x["pos"] : x["pos"] + x["size"]]))
                held += x["size"]
            if held > 8_000_000:
                yield _slices(rows)
                rows, held = [], 0
        if rows:
            yield _slices(rows)


def _slices(rows):
    a, d, e, t = zip(*rows, strict=True)
    return pa.RecordBatch.from_arrays([pa.array(a, pa.int64()), pa.array(d, pa.int64()), pa.array(e, pa.int32()), pa.array(t, pa.binary())], names=["anchor", "digest", "lead", "text"])


def _scan_groups(length: int):
    """Rows sorted by anchor to extents (anchor, digest, start, stop) inside the segment."""

    def spans(group):
        found: dict[int, list[tuple[int, int]]] = {}
        leads, texts = [g[1] for g in group], [g[2] for g in group]
        for extent, members in maximal_repeats(texts, leads, length):
            for x, left in members:
                found.setdefault(x, []).append((leads[x] - left, leads[x] + extent))
        return [(group[x][0], a, b) for x, s in found.items() for a, b in merged(s)]

    def run(batches):
        anchor, group, out = None, [], []
        for batch in batches:
            for a, d, e, t in zip(*(batch.column(i).to_pylist() for i in range(4)), strict=True):
                if a != anchor:
                    if len(group) > 1:
                        out += [(anchor, *x) for x in spans(group)]
                    anchor, group = a, []
                    if len(out) > 20_000:
                        yield _extents(out)
                        out = []
                group.append((d, e, t))
        if len(group) > 1:
            out += [(anchor, *x) for x in spans(group)]
        if out:
            yield _extents(out)

    return run


def _extents(out):
    a, d, s, e = zip(*out, strict=True)
    return pa.RecordBatch.from_arrays([pa.array(a, pa.int64()), pa.array(d, pa.int64()), pa.array(s, pa.int32()), pa.array(e, pa.int32())], names=["anchor", "digest", "start", "stop"])


def band_pieces(size: int, lead: int, step: int, length: int = LENGTH) -> list[tuple[int, int, int, int, int]]:
    """Pieces of a segment: band, start and stop of the piece, start and stop of the band's core. Every window of the segment lies in exactly one."""
    out = []
    # A window is told by its reach: its bytes from the anchor's first on.
    reach, most = length - lead, size - lead
    while reach <= most:
        band = (reach - GRAM) // step
        least = GRAM + band * step
        last = min(least + step - 1, length)
        stop = min(last, most)
        out.append((band, lead + reach - length, lead + stop, lead + last - length, lead + least))
        reach = stop + 1
    return out


def _split_segments(step: int, length: int):
    """Pieces of segments: anchor, digest, core, piece, pos, size, lead, without text. Core tells groups apart, piece the bytes in it."""

    def run(batches):
        for batch in batches:
            rows = []
            for a, d, e, t in zip(*(batch.column(i).to_pylist() for i in range(4)), strict=True):
                view, seed = memoryview(t), a % (1 << 64)
                for band, start, stop, c0, c1 in band_pieces(len(t), e, step, length):
                    core = xxhash.xxh3_64_intdigest(view[c0:c1], seed ^ band)
                    # The lead is part of the piece: pieces of a band may be cut by their segments at other places.
                    rows.append((a, d, core, xxhash.xxh3_64_intdigest(view[start:stop], e - start), start, stop - start, e - start))
                if len(rows) > 50_000:
                    yield _pieces(rows)
                    rows = []
            if rows:
                yield _pieces(rows)

    return run


def _pieces(rows):
    a, d, c, p, *small = zip(*rows, strict=True)
    signed = [pa.array(np.array(x, np.uint64).view(np.int64)) for x in (c, p)]
    return pa.RecordBatch.from_arrays([pa.array(a, pa.int64()), pa.array(d, pa.int64()), *signed, *[pa.array(x, pa.int32()) for x in small]], names=["anchor", "digest", "core", "piece", "pos", "size", "lead"])


def _group_extents(texts: DataFrame, length: int, group_limit: int, bands: tuple[int, ...] = BANDS) -> DataFrame:
    """Extents (anchor, digest, start, stop) of the repeats among distinct segments of an anchor (anchor, digest, lead, text)."""
    scan, kind = freed(_scan_groups(length)), "anchor long, digest long, start int, stop int"
    large = cut(texts.groupBy("anchor").agg(F.count("*").alias("m")).where(F.col("m") > group_limit).select(F.col("anchor").alias("k"))) if bands else None
    if large is None or large.isEmpty():
        return texts.repartition("anchor").sortWithinPartitions("anchor").mapInArrow(scan, kind)
    many = may_hold(large)
    dealt = settled(texts.withColumnRenamed("anchor", "k"))
    small = dealt.where(~many).withColumnRenamed("k", "anchor").repartition("anchor").sortWithinPartitions("anchor")
    extents = small.mapInArrow(scan, kind)

    wide = dealt.where(many).withColumnRenamed("k", "anchor")
    pieces = cut(wide.mapInArrow(freed(_split_segments(bands[0], length)), "anchor long, digest long, core long, piece long, pos int, size int, lead int"))
    distinct = cut(pieces.groupBy("core", "piece").agg(F.count("*").alias("n"), F.min_by(F.struct("anchor", "digest", "pos", "size", "lead"), F.struct("anchor", "digest")).alias("one")))
    alike = distinct.where("n > 1").select("core", "piece", F.lit(0).alias("start"), F.col("one.size").alias("stop"))
    mixed = distinct.groupBy("core").agg(F.count("*").alias("m")).where("m > 1").select("core")
    wanted = distinct.join(mixed, "core").select("one.anchor", "one.digest", "core", "piece", "one.pos", "one.size", "one.lead")
    parts = cut(
        wanted.join(wide.select("anchor", "digest", "text"), ["anchor", "digest"])
        .select(F.col("core").alias("anchor"), F.col("piece").alias("digest"), "lead", F.substring("text", F.col("pos") + 1, F.col("size")).alias("text"))
    )
    inner = _group_extents(parts, length, group_limit, bands[1:]).withColumnsRenamed({"anchor": "core", "digest": "piece"})
    split = pieces.join(alike.unionByName(inner), ["core", "piece"]).select("anchor", "digest", (F.col("pos") + F.col("start")).alias("start"), (F.col("pos") + F.col("stop")).alias("stop"))
    return extents.unionByName(split)


def repeat_spans(docs: DataFrame, length: int = LENGTH, id_col: str = "doc_id", text_col: str = "text", group_limit: int = GROUP_LIMIT) -> DataFrame:
    """Spans of repeated bytes as (id, k, spans), one row per key of `_keyed`."""
    kind = docs.schema[id_col].dataType.simpleString()
    keyed = _keyed(docs, id_col, text_col)
    marks = cut(keyed.select("id", "k", "text").mapInArrow(freed(_emit_segments(length)), f"anchor long, digest long, id {kind}, k long, pos int, lead int, size int, times int, extent int"))
    shared = marks.groupBy("anchor").agg(F.sum("times").alias("n"), F.min("digest").alias("d0"), F.max("digest").alias("d1")).where("n > 1")
    places = cut(marks.join(shared.select("anchor", (F.col("d0") != F.col("d1")).alias("mixed")), "anchor"))
    drop_cut(marks)
    # Segments that are equal to another one are repeats as a whole: all of an anchor, or one after the other in a text.
    alike = places.where("not mixed or times > 1").select("id", "k", F.col("pos").alias("start"), (F.col("pos") + F.col("extent")).alias("stop"))

    mixed = places.where("mixed")
    distinct = mixed.groupBy("anchor", "digest").agg(F.sum("times").alias("n"), F.min_by(F.struct("id", "k", "pos", "lead", "size"), F.struct("k", "pos")).alias("one"))
    wanted = distinct.select("one.id", "one.k", F.struct("anchor", "digest", "one.pos", "one.lead", "one.size").alias("x")).groupBy("id", "k").agg(F.collect_list("x").alias("want"))
    wanted = cut(wanted)
    # Rows with one key have one text. Only documents with a wanted segment are shuffled.
    named = wanted.withColumnsRenamed({"id": "want_id", "k": "want_k"})
    same = F.col("k").eqNullSafe(F.col("want_k")) & F.col("id").eqNullSafe(F.col("want_id"))
    held = thin(keyed.select("id", "k", "text"), wanted).join(named, same).select("want", "text")
    texts = cut(held.mapInArrow(freed(_slice_segments), "anchor long, digest long, lead int, text binary").dropDuplicates(["anchor", "digest"]))

    extents = _group_extents(texts, length, group_limit)
    several = distinct.where("n > 1").select("anchor", "digest", F.lit(0).alias("start"), F.col("one.size").alias("stop"))
    extents = cut(extents.unionByName(several))
    drop_cut(texts)

    unlike = mixed.where("times = 1").join(extents, ["anchor", "digest"]).select("id", "k", (F.col("pos") + F.col("start")).alias("start"), (F.col("pos") + F.col("stop")).alias("stop"))
    return alike.unionByName(unlike).groupBy("id", "k").agg(F.collect_set(F.struct("start", "stop")).alias("spans"))


def _with_spans(docs: DataFrame, length: int, id_col: str, text_col: str, group_limit: int, passage: int | None = None) -> tuple[DataFrame, DataFrame]:
    """Rows of `_keyed` without spans, and those that may have some, with them. Only these are shuffled. With `passage`, spans of that length come beside them as `passages`."""
    spans = settle(lambda: repeat_spans(docs, length, id_col, text_col, group_limit).withColumnsRenamed({"id": "span_id", "k": "span_k"}))
    keys = spans.select(F.col("span_k").alias("k"))
    if passage is not None:
        # A repeat holds repeats of every lesser length, so no document has spans alone.
        wide = settle(lambda: repeat_spans(docs, passage, id_col, text_col, group_limit).select(F.col("id").alias("wide_id"), F.col("k").alias("wide_k"), F.col("spans").alias("passages")))
        keys = wide.select(F.col("wide_k").alias("k"))
        both = F.col("wide_k").eqNullSafe(F.col("span_k")) & F.col("wide_id").eqNullSafe(F.col("span_id"))
        spans = wide.join(spans, both, "left").select(F.col("wide_id").alias("span_id"), F.col("wide_k").alias("span_k"), "spans", "passages")
    rows = settled(_keyed(docs, id_col, text_col))
    touched = may_hold(keys)
    met = rows.where(touched).join(spans, F.col("k").eqNullSafe(F.col("span_k")) & F.col("id").eqNullSafe(F.col("span_id")), "left")
    return rows.where(~touched), met


def _kept(data: bytes, spans: list[tuple[int, int]]) -> bytes:
    out, at = [], 0
    for a, b in spans:
        out.append(data[at:a])
        at = b
    out.append(data[at:])
    return b"".join(out)


def _spans_of(value) -> list[tuple[int, int]]:
    return merged((x["start"], x["stop"]) for x in value or ())


def _passages(data: bytes, spans: list[tuple[int, int]]) -> int:
    """Spans of over `PASSAGE_WORDS` words, by white space."""
    return sum(len(data[a:b].split()) > PASSAGE_WORDS for a, b in spans)


def _whole_chars(data: bytes, spans: list[tuple[int, int]]) -> list[tuple[int, int]]:
    """Spans less the characters that they cover in part."""
    out = []
    for a, b in spans:
        while a < b and data[a] & 0xC0 == 0x80:
            a += 1
        while b > a and b < len(data) and data[b] & 0xC0 == 0x80:
            b -= 1
        out.append((a, b))
    return out


def digest_kept(
    docs: DataFrame, length: int = LENGTH, id_col: str = "doc_id", text_col: str = "text", group_limit: int = GROUP_LIMIT, with_text: bool = False, passage: int | None = None,
) -> DataFrame:
    """One row per document: id, n_bytes, n_removed, n_spans, kept_sha256; `with_text` adds the text that is left, where characters that are covered in part stay whole.
    `passage`, `length` at most, adds n_passages: runs of bytes covered by repeated strings of `passage` bytes that have over `PASSAGE_WORDS` words. They change nothing of what is removed."""
    if passage is not None and not GRAM <= passage <= length:
        raise ValueError(f"a passage has {GRAM} to {length} bytes")

    def run(batches):
        for batch in (part for whole in batches for part in slices(whole, "text")):
            ids, texts, rows = batch.column(0), batch.column(1), []
            wide = batch.column(3).to_pylist() if passage is not None else [None] * batch.num_rows
            for i, (spans, more) in enumerate(zip(map(_spans_of, batch.column(2).to_pylist()), map(_spans_of, wide), strict=True)):
                raw = texts[i].as_py()
                data = _bytes_of(raw)
                left = None if raw is None else _kept(data, _whole_chars(data, spans)).decode("utf-8", "replace")
                rows.append((len(data), sum(b - a for a, b in spans), len(spans), hashlib.sha256(_kept(data, spans)).hexdigest(), left, _passages(data, more)))
            kinds = (pa.int64(),) * 3 + (pa.string(),) * 2 + (pa.int64(),)
            yield pa.RecordBatch.from_arrays([ids, *[pa.array(c, t) for c, t in zip(zip(*rows, strict=True), kinds, strict=True)]], names=["id", *names])

    names = ["n_bytes", "n_removed", "n_spans", "kept_sha256", "text", "n_passages"]
    shown = [n for n in names if (with_text or n != "text") and (passage is not None or n != "n_passages")]
    kind = docs.schema[id_col].dataType.simpleString()
    rest, met = _with_spans(docs, length, id_col, text_col, group_limit, passage)
    data, none = F.coalesce("text", F.lit(b"")), F.lit(0).cast("long")
    same = rest.select("id", F.octet_length(data).cast("long").alias("n_bytes"), none.alias("n_removed"), none.alias("n_spans"), F.sha2(data, 256).alias("kept_sha256"), F.col("text").cast("string").alias("text"), none.alias("n_passages"))
    less = met.select("id", "text", "spans", *(["passages"] if passage is not None else [])).mapInArrow(freed(run), f"id {kind}, n_bytes long, n_removed long, n_spans long, kept_sha256 string, text string, n_passages long")
    return same.unionByName(less).select(F.col("id").alias(id_col), *shown)


def remove_repeats(docs: DataFrame, length: int = LENGTH, id_col: str = "doc_id", text_col: str = "text", group_limit: int = GROUP_LIMIT) -> DataFrame:
    """The rows of `docs` with the text less its repeated bytes; characters that a span covers in part stay whole."""

    def run(batches):
        for batch in (part for whole in batches for part in slices(whole, "text")):
            texts, out = batch.column(1), []
            for i, spans in enumerate(map(_spans_of, batch.column(2).to_pylist())):
                data = texts[i].as_py()
                out.append(None if data is None else _kept(data, _whole_chars(data, spans)).decode("utf-8", "replace"))
            yield pa.RecordBatch.from_arrays([batch.column(0), pa.array(out, pa.string())], names=["rest", "kept"])

    rest, met = _with_spans(docs, length, id_col, text_col, group_limit)
    kind = met.schema["rest"].dataType.simpleString()
    kept = rest.select("rest", F.col("text").cast("string").alias("kept")).unionByName(met.select("rest", "text", "spans").mapInArrow(freed(run), f"rest {kind}, kept string"))
    return kept.select(*[(F.col("kept") if c == text_col else F.col("rest").getField(c)).alias(c) for c in docs.columns])


def op2_interval_tree(spark: SparkSession, sf_dir: str) -> DataFrame:
    """Repeats of 400 bytes removed from every document: counts and digests, the text that is left, and whether something went. Beside them, how many passages
    of over 50 words it shares with another place, also those of under 400 bytes, which stay."""
    out = digest_kept(table(spark, sf_dir, "documents"), with_text=True, passage=PASSAGE)
    return out.withColumn("repeated", F.col("n_removed") > 0).withColumn("has_passage", F.col("n_passages") > 0)
