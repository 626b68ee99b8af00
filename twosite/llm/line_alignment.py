"""Line dedup by pairwise alignment: overlapping documents are aligned with patience diff, and aligned blocks go from the later one.

Documents with equal texts form a class and are aligned as one. Runs of lines link documents, however many hold them: the shortest run from each line on, and back from each line, that is large enough
for a block (`by="runs"`, as the query and the pipeline do). The default of `align_lines` links by single lines, which is less: lines in over `RARE_CLASSES` classes and under
`LONG_CHARS`, or under `RARE_CHARS`, link nothing. Each class that holds such a run is paired with the run's first holder, so a run of m documents makes m pairs, not m squared, and its first holder keeps it.
Pairs are aligned on line hashes: lines that occur once in both texts are matched, the longest rising run of them is kept, matches grow over equal neighbours, and the gaps
between are aligned the same way. A block of aligned lines is deleted from the later document if it has `BLOCK_LINES` lines with words or `BLOCK_CHARS` characters.
Runs of that size which both texts hold and patience leaves, as they moved or recur, go too. Each line with a word of a block that any earlier document holds is in a run
within that block, so alignment with the first holders of runs takes the same lines with words as alignment with every earlier document.

Documents are ordered by id, rows with a null id last, then by text. Copies of a class are later than its first document and lose all their lines, if these make a block.

Defined results: null text stays null; empty text and texts without a line that others have stay as they are; a document may lose all its lines, and is
empty then; repeated rows (same id and text) are one document and get one result; a text of any length is one row, but only its hashes are aligned.
"""

from __future__ import annotations

from bisect import bisect_left

import numpy as np
import pyarrow as pa
from pyspark.sql import DataFrame, SparkSession
from pyspark.sql import functions as F

from twosite.llm.common import cut, freed, settle, table
from twosite.llm.thinning import may_hold, settled, thin

#: For links by single lines: classes that a rare line is in at most, and its characters at least.
RARE_CLASSES, RARE_CHARS = 16, 12
#: Characters from which a single line links documents whatever the number of classes.
LONG_CHARS = 60
BLOCK_LINES, BLOCK_CHARS = 3, 200

#: Odd, so that it has an inverse modulo 2^64.
_BASE = 0x9E3779B97F4A7C15

_BLANKS = " \t\n\x0b\f\r"


def rising(pairs: list[tuple[int, int]]) -> list[tuple[int, int]]:
    """Longest run of pairs, given in order of their first part, whose second parts rise (patience sorting)."""
    tops: list[int] = []
    piles: list[int] = []
    below = [-1] * len(pairs)
    for n, (_, j) in enumerate(pairs):
        at = bisect_left(tops, j)
        below[n] = piles[at - 1] if at else -1
        if at == len(tops):
            tops.append(j)
            piles.append(n)
        else:
            tops[at], piles[at] = j, n
    out, n = [], piles[-1] if piles else -1
    while n >= 0:
        out.append(pairs[n])
        n = below[n]
    return out[::-1]


def patience(a: list[int], b: list[int]) -> list[tuple[int, int, int]]:
    """Aligned blocks (place in a, place in b, lines) of two sequences, in order."""
    matched: list[tuple[int, int]] = []
    todo = [(0, len(a), 0, len(b))]
    while todo:
        a0, a1, b0, b1 = todo.pop()
        while a0 < a1 and b0 < b1 and a[a0] == b[b0]:
            matched.append((a0, b0))
            a0, b0 = a0 + 1, b0 + 1
        while a0 < a1 and b0 < b1 and a[a1 - 1] == b[b1 - 1]:
            a1, b1 = a1 - 1, b1 - 1
            matched.append((a1, b1))
        if a0 == a1 or b0 == b1:
            continue
        once: dict[int, list[int]] = {}
        for i in range(a0, a1):
            once.setdefault(a[i], [0, 0, i, -1])[0] += 1
        for j in range(b0, b1):
            if (x := once.get(b[j])) is not None:
                x[1] += 1
                x[3] = j
        anchors = rising([(i, j) for n, m, i, j in once.values() if n == m == 1])
        i0, j0 = a0, b0
        for i, j in anchors:
            todo.append((i0, i, j0, j))
            matched.append((i, j))
            i0, j0 = i + 1, j + 1
        if anchors:
            todo.append((i0, a1, j0, b1))
    blocks: list[list[int]] = []
    for i, j in sorted(matched):
        if blocks and blocks[-1][0] + blocks[-1][2] == i and blocks[-1][1] + blocks[-1][2] == j:
            blocks[-1][2] += 1
        else:
            blocks.append([i, j, 1])
    return [tuple(x) for x in blocks]


def runs_of(chars: list[int], block_lines: int = BLOCK_LINES, block_chars: int = BLOCK_CHARS) -> set[tuple[int, int]]:
    """Line spans of the shortest runs, on from each line with a word and back from each, that can form a block."""
    at = [i for i, c in enumerate(chars) if c]
    out = set()
    for n in range(len(at)):
        for step in (1, -1):
            m, total = n, chars[at[n]]
            while abs(m - n) + 1 < block_lines and total < block_chars and 0 <= m + step < len(at):
                m += step
                total += chars[at[m]]
            if abs(m - n) + 1 >= block_lines or total >= block_chars:
                out.add((at[min(n, m)], at[max(n, m)] + 1))
    return out


def removable(a: list[int], chars: list[int], b: list[int], block_lines: int = BLOCK_LINES, block_chars: int = BLOCK_CHARS) -> list[tuple[int, int]]:
    """Line spans of `a` that go, given the characters of its lines: aligned blocks, then runs in both that are not aligned."""
    out = []
    for i, _, n in patience(a, b):
        sizes = [c for c in chars[i : i + n] if c]
        if len(sizes) >= block_lines or sum(sizes) >= block_chars:
            out.append((i, i + n))
    gone = bytearray(len(a))
    for i, j in out:
        gone[i:j] = b"\1" * (j - i)
    known = set(b)
    if not any(c and not g and x in known for x, c, g in zip(a, chars, gone, strict=True)):
        return out
    size = dict(zip(a, chars, strict=True))
    # Lines that only b has end a run, as one of full size does.
    there = {tuple(b[i:j]) for i, j in runs_of([size.get(x, block_chars) for x in b], block_lines, block_chars)}
    return out + [(i, j) for i, j in sorted(runs_of(chars, block_lines, block_chars)) if not all(gone[i:j]) and tuple(a[i:j]) in there]


def run_bounds(sizes: np.ndarray, text: np.ndarray) -> tuple[np.ndarray, np.ndarray]:
    """`runs_of` over the lines of all texts in a row, `text` being the text of each line: first line and last line of each run, some of them twice."""
    at = np.flatnonzero(sizes > 0)
    n = len(at)
    ends = np.cumsum(sizes[at], dtype=np.int64)
    starts = ends - sizes[at]
    i = np.arange(n)
    last = np.minimum(i + BLOCK_LINES - 1, np.searchsorted(ends, starts + BLOCK_CHARS))
    first = np.maximum(i - BLOCK_LINES + 1, np.searchsorted(starts, ends - BLOCK_CHARS, side="right") - 1)
    low, high = np.concatenate([i, first]), np.concatenate([last, i])
    ok = (low >= 0) & (high < n)
    low, high = at[low[ok]], at[high[ok]]
    ok = text[low] == text[high]
    return low[ok], high[ok]


def run_keys(hs: np.ndarray, first: np.ndarray, last: np.ndarray) -> np.ndarray:
    """Hashes of runs of lines, blank ones within included: differences of prefix sums of a polynomial modulo 2^64, moved to the same power."""
    n = len(hs)
    powers, inverses = (np.cumprod(np.concatenate([np.ones(1, np.uint64), np.full(n, x, np.uint64)]), dtype=np.uint64) for x in (_BASE, pow(_BASE, -1, 1 << 64)))
    sums = np.concatenate([np.zeros(1, np.uint64), np.cumsum(hs.view(np.uint64) * powers[:n], dtype=np.uint64)])
    return ((sums[last + 1] - sums[first]) * inverses[first]).view(np.int64)


def _runs(batches):
    for batch in batches:
        hs, sizes = batch.column(1), batch.column(2)
        counts = np.diff(hs.offsets.to_numpy())
        text = np.repeat(np.arange(batch.num_rows), counts)
        first, last = run_bounds(sizes.flatten().to_numpy(zero_copy_only=False), text)
        keys = run_keys(np.ascontiguousarray(hs.flatten().to_numpy(zero_copy_only=False)), first, last)
        of = text[first]
        by = np.lexsort((keys, of))
        of, keys = of[by], keys[by]
        new = np.ones(len(by), bool)
        new[1:] = (of[1:] != of[:-1]) | (keys[1:] != keys[:-1])
        of, keys = of[new], keys[new]
        offsets = np.concatenate([[0], np.cumsum(np.bincount(of, minlength=batch.num_rows))])
        yield pa.RecordBatch.from_arrays([batch.column(0), pa.ListArray.from_arrays(pa.array(offsets, pa.int32()), pa.array(keys, pa.int64()))], names=["order", "ks"])


def _align(batches):
    for batch in batches:
        classes, starts, stops = [], [], []
        for c, a, chars, b in zip(*(batch.column(n).to_pylist() for n in range(4)), strict=True):
            for i, j in removable(a, chars, b):
                classes.append(c)
                starts.append(i)
                stops.append(j)
        yield pa.RecordBatch.from_arrays([pa.array(classes, pa.binary()), pa.array(starts, pa.int32()), pa.array(stops, pa.int32())], names=["c", "start", "stop"])


def _classes(docs: DataFrame, id_col: str, text_col: str) -> DataFrame:
    """One row per text: c (digest), first (order of its first document), m (documents), hs and sizes of its lines."""
    text = F.col("text")
    lines = F.split(text, "\n")
    bare = lambda x: F.btrim(x, F.lit(_BLANKS))
    rows = docs.select(F.col(id_col).alias("id"), F.col(text_col).cast("string").alias("text")).where(text.isNotNull() & (text != "")).select(
        F.unhex(F.md5("text")).alias("c"), F.struct(F.col("id").isNull().alias("late"), "id").alias("order"),
        F.transform(lines, lambda x: F.xxhash64(bare(x))).alias("hs"), F.transform(lines, lambda x: F.length(F.translate(x, _BLANKS, ""))).alias("sizes"),
    )
    return rows.groupBy("c").agg(F.min("order").alias("first"), F.count_distinct("order.late", F.coalesce("order.id", F.lit(0))).alias("m"), F.any_value("hs").alias("hs"), F.any_value("sizes").alias("sizes"))


def _held(classes: DataFrame, by: str) -> DataFrame:
    """What may link classes: order (of the class), k, size (null for runs)."""
    order = F.struct("first", "c")
    if by == "runs":
        ordered = classes.select(order.alias("order"), "hs", "sizes")
        return ordered.mapInArrow(freed(_runs), f"order {ordered.schema['order'].dataType.simpleString()}, ks array<bigint>").select("order", F.explode("ks").alias("k"), F.lit(None).cast("int").alias("size"))
    lines = classes.select(order.alias("order"), F.explode(F.array_distinct(F.arrays_zip("hs", "sizes"))).alias("x"))
    return lines.where(F.col("x.sizes") >= RARE_CHARS).select("order", F.col("x.hs").alias("k"), F.col("x.sizes").alias("size"))


def _pairs(classes: DataFrame, by: str) -> DataFrame:
    """Classes to align: c, and owner, the first holder of something that links it."""
    held = cut(_held(classes, by))
    # Only keys travel to find the few that several classes hold.
    links = F.lit(True) if by == "runs" else (F.col("n") <= RARE_CLASSES) | (F.col("size") >= LONG_CHARS)
    several = cut(held.groupBy("k").agg(F.count("*").alias("n"), F.max("size").alias("size")).where((F.col("n") > 1) & links).select("k"))
    near = cut(thin(held.select("k", "order"), several).join(several, "k", "left_semi"))
    # Written first, so that the join below stands alone in its stage and a hot run can be split.
    owners = cut(near.groupBy("k").agg(F.min("order").alias("owner")))
    return near.join(owners, "k").where(F.col("owner.c") != F.col("order.c")).select(F.col("order.c").alias("c"), F.col("owner.c").alias("owner")).distinct()


def _removals(docs: DataFrame, id_col: str, text_col: str, by: str) -> DataFrame:
    classes = cut(_classes(docs, id_col, text_col))
    pairs = cut(_pairs(classes, by))
    paired = pairs.select(F.xxhash64("c").alias("k")).unionByName(pairs.select(F.xxhash64("owner").alias("k")))
    lines = cut(thin(classes.select(F.xxhash64("c").alias("k"), "c", "hs", "sizes"), paired).drop("k"))
    later = pairs.join(lines, "c")
    both = later.join(lines.select(F.col("c").alias("owner"), F.col("hs").alias("other")), "owner").select("c", "hs", "sizes", "other")
    spans = both.mapInArrow(freed(_align), "c binary, start int, stop int").groupBy("c").agg(F.collect_set(F.struct("start", "stop")).alias("spans"))
    counted = F.filter("sizes", lambda x: x > 0)
    whole = (F.size(counted) >= BLOCK_LINES) | (F.aggregate(counted, F.lit(0).cast("long"), lambda a, x: a + x) >= BLOCK_CHARS)
    copied = classes.where((F.col("m") > 1) & whole).select("c", "first", F.lit(None).cast(spans.schema["spans"].dataType).alias("spans"))
    acts = copied.unionByName(spans.select("c", F.lit(None).cast(classes.schema["first"].dataType).alias("first"), "spans"))
    return acts.groupBy("c").agg(F.max("first").alias("first"), F.max(F.col("first").isNotNull()).alias("whole"), F.first("spans", ignorenulls=True).alias("spans")).withColumn("k", F.xxhash64("c"))


def removals(docs: DataFrame, id_col: str = "doc_id", text_col: str = "text", by: str = "lines") -> DataFrame:
    """c, first, whole, spans, k: for each text that loses lines, the spans its first document loses, and whether its copies lose all (then first has the order of the one that does not)."""
    return settle(lambda: _removals(docs, id_col, text_col, by))


def align_lines(docs: DataFrame, id_col: str = "doc_id", text_col: str = "text", by: str = "lines") -> DataFrame:
    """The rows of `docs` as (row, text, n_lines, n_removed): all columns but the text in `row`, and the text that is left. `by`: what links documents, "runs" or single "lines"."""
    acts = removals(docs, id_col, text_col, by)
    text = F.col("text")
    row = F.struct(*[F.col(f"`{c}`") for c in docs.columns if c != text_col]).alias("row")
    rows = docs.select(row, F.col(f"`{id_col}`").alias("id"), F.col(f"`{text_col}`").cast("string").alias("text"))
    rows = settled(rows.withColumn("c", F.unhex(F.md5("text"))).withColumn("k", F.xxhash64("c")))
    touched = F.coalesce(may_hold(acts.select("k")) & text.isNotNull(), F.lit(False))
    n_lines = F.coalesce(F.size(F.split(text, "\n")), F.lit(0)).cast("long")
    rest = rows.where(~touched).select("row", "text", F.when(text.isNull(), 0).otherwise(n_lines).cast("long").alias("n_lines"), F.lit(0).cast("long").alias("n_removed"))
    # Texts that may lose lines, and only those, are shuffled.
    met = rows.where(touched).join(acts.drop("k"), "c", "left")
    is_first = F.col("id").eqNullSafe(F.col("first.id"))
    inside = lambda x, i: F.exists("spans", lambda s: (i >= s["start"]) & (i < s["stop"]))
    left = F.when(F.col("whole") & ~is_first, F.array().cast("array<string>")).when(F.col("spans").isNotNull(), F.filter(F.split(text, "\n"), lambda x, i: ~inside(x, i))).otherwise(F.split(text, "\n"))
    met = met.select("row", left.alias("left"), n_lines.alias("n_lines")).select("row", F.array_join("left", "\n").alias("text"), "n_lines", (F.col("n_lines") - F.size("left")).alias("n_removed"))
    return rest.unionByName(met)


def drop_aligned(docs: DataFrame, id_col: str = "doc_id", text_col: str = "text", length_col: str = "n_chars") -> DataFrame:
    """The rows of `docs` with the text that is left and its length; rows that lost every line with a word go."""
    out = align_lines(docs, id_col, text_col, "runs").where("n_removed = 0 or " + f"translate(text, '{_BLANKS}', '') <> ''")
    new = {text_col: F.col("text"), length_col: F.length("text")}
    return out.select(*[(new[f.name].cast(f.dataType) if f.name in new else F.col("row").getField(f.name)).alias(f.name) for f in docs.schema.fields])


def op10_line_alignment(spark: SparkSession, sf_dir: str) -> DataFrame:
    """What aligned line dedup leaves of every document: doc_id, n_lines, n_removed, text."""
    docs = table(spark, sf_dir, "documents").select("doc_id", "text")
    return align_lines(docs, by="runs").select("row.doc_id", "n_lines", "n_removed", "text")
