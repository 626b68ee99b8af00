"""Near-duplicate documents by min-max hashing (Ji et al., 2013).

Each permutation of the shingle hashes gives two signature values, its minimum and its maximum, so half as many hash evaluations fill
a signature; the share of equal values estimates the Jaccard similarity without bias, with less variance than minima alone.
Bands of the signature propose candidates; similarity on the full sets decides.

Plan: documents with equal shingle sets form one class and go on as one row. Of the classes that share a band, each is compared with the band's hub,
one of them by a hash that differs by band, on the full sets: m pairs for m classes. Confirmed links make components. Pairs inside a component need no look any more; those between
components that still share a band go through an exact prefix join over the full sets, which makes only pairs that can reach the threshold.
So no link between components is left out where a band was shared, and no band is multiplied out.

Defined results: null text, and text without a word, has no shingles and no links; a text of fewer words than a shingle has its whole sequence as
one; repeated rows are copies; ids are whole numbers, and a row with a null id joins its class without naming it (alone, its component is null).
"""

from __future__ import annotations

import re

import numpy as np
import pyarrow as pa
import xxhash
from pyspark.sql import DataFrame, SparkSession
from pyspark.sql import functions as F

from twosite.llm.common import cut, drop_cut, freed, settle, slices, table
from twosite.llm.thinning import may_hold, settled, thin

#: Permutations; a signature has twice as many values.
PERMUTATIONS = 60
#: Bands and values in each: a pair of similarity s shares none with probability (1 - s^5)^24, which is 8 in 10 million at 0.85 and 7 in 100,000 at 0.8.
BANDS, WIDTH = 24, 5
#: One band in so many is compared first.
HUB_SHARE = 3

_UPPER = bytes(range(65, 91))
_FOLD = bytes.maketrans(_UPPER, _UPPER.lower())
_WORD = re.compile(rb"[^\x20\x09-\x0d]+")


def shingle_hashes(text: bytes, size: int) -> np.ndarray:
    """Distinct 64-bit hashes of the word shingles of a text, in order."""
    words = _WORD.findall(text.translate(_FOLD))
    if not words:
        return np.empty(0, np.uint64)
    digest = xxhash.xxh3_64_intdigest
    h = np.array([digest(w) for w in words], np.uint64)
    size = min(size, len(words))
    out = np.zeros(len(words) - size + 1, np.uint64)
    for k in range(size):  # order of the words counts
        out = out * np.uint64(0x9E3779B97F4A7C15) + h[k : len(h) - size + 1 + k]
        out ^= out >> np.uint64(29)
        out *= np.uint64(0xBF58476D1CE4E5B9)
    return np.unique(out ^ out >> np.uint64(32))


def permutation_keys(n: int) -> tuple[np.ndarray, np.ndarray]:
    rng = np.random.Generator(np.random.PCG64(20240229))
    return rng.integers(1, 1 << 63, n, np.uint64) * np.uint64(2) + np.uint64(1), rng.integers(0, 1 << 63, n, np.uint64)


def signature(hashes: np.ndarray, keys: tuple[np.ndarray, np.ndarray], chunk: int = 4096) -> np.ndarray:
    """Minimum of each permutation, then maximum of each: 32-bit values."""
    a, b = keys
    low, high = np.full(len(a), (1 << 64) - 1, np.uint64), np.zeros(len(a), np.uint64)
    for i in range(0, len(hashes), chunk):
        x = hashes[i : i + chunk, None] * a + b
        x ^= x >> np.uint64(32)
        low, high = np.minimum(low, x.min(0)), np.maximum(high, x.max(0))
    return np.concatenate((low, high))


def band_order(permutations: int, bands: int, width: int) -> np.ndarray:
    """Signature places of each band; a permutation's minimum and maximum go to different bands."""
    places = np.concatenate((np.arange(permutations), permutations + (np.arange(permutations) + permutations // 2) % permutations))
    return places[: bands * width].reshape(bands, width)


def _signatures(size: int, permutations: int, bands: int, width: int):
    """id, k, text to id, k, set size, set digest, band keys."""

    def run(batches):
        keys, order = permutation_keys(permutations), band_order(permutations, bands, width)
        for batch in (part for whole in batches for part in slices(whole, "text")):
            texts, n, digests, band_rows = batch.column(2), [], [], []
            for i in range(batch.num_rows):
                s = shingle_hashes(texts[i].as_py() or b"", size)
                n.append(len(s))
                digests.append(xxhash.xxh3_128_digest(s.tobytes()) if len(s) else b"")
                values = signature(s, keys)[order] if len(s) else ()
                band_rows.append(np.array([xxhash.xxh3_64_intdigest(v.tobytes()) for v in values], np.uint64).view(np.int64))
            yield pa.RecordBatch.from_arrays([batch.column(0), batch.column(1), pa.array(n, pa.int64()), pa.array(digests, pa.binary()), _lists(band_rows)], names=["id", "k", "n", "digest", "bands"])

    return run


def _full_sets(size: int):
    """id, k, text to set digest, set size, set."""

    def run(batches):
        for batch in (part for whole in batches for part in slices(whole, "text")):
            texts = batch.column(2)
            sets = [s for i in range(batch.num_rows) if len(s := shingle_hashes(texts[i].as_py() or b"", size))]
            digests = [xxhash.xxh3_128_digest(s.tobytes()) for s in sets]
            yield pa.RecordBatch.from_arrays([pa.array(digests, pa.binary()), pa.array([len(s) for s in sets], pa.int64()), _lists([s.view(np.int64) for s in sets])], names=["c", "n", "shingles"])

    return run


def _lists(rows: list[np.ndarray]) -> pa.Array:
    ends = np.concatenate(([0], np.cumsum([len(r) for r in rows]))).astype(np.int32)
    return pa.ListArray.from_arrays(pa.array(ends), pa.array(np.concatenate(rows) if rows else np.empty(0, np.int64)))


def connect(edges: DataFrame) -> tuple[DataFrame, DataFrame | None]:
    """Smallest reachable node of each node of `edges` (a, b), by alternating large-star and small-star rounds (Kiveris et al., 2014).
    Returns (node, root) and the written table behind it."""
    now = cut(edges.select(F.least("a", "b").alias("a"), F.greatest("a", "b").alias("b")).where("a < b").distinct())
    last = _mark(now)
    while True:
        both = now.unionByName(now.select(F.col("b").alias("a"), F.col("a").alias("b")))
        # Large star: larger neighbours of a node move to its smallest one.
        least = both.groupBy("a").agg(F.min("b").alias("m")).select("a", F.least("a", "m").alias("m"))
        large = both.where("b > a").join(least, "a").select(F.col("m").alias("a"), "b").distinct()
        # Small star: smaller neighbours of a node, and the node, move to the smallest one.
        least = large.groupBy("b").agg(F.min("a").alias("m"))
        small = large.join(least, "b").select(F.col("m").alias("x"), F.col("a").alias("y")).unionByName(least.select(F.col("m").alias("x"), F.col("b").alias("y")))
        new = cut(small.where("x < y").select(F.col("x").alias("a"), F.col("y").alias("b")).distinct())
        mark = _mark(new)
        drop_cut(now)
        now = new
        if mark == last:
            return now.select(F.col("b").alias("node"), F.col("a").alias("root")), now
        last = mark


def _mark(edges: DataFrame) -> tuple:
    """Number and sum of hashes of the edges: two equal marks, and a round has changed nothing."""
    return tuple(edges.agg(F.count("*"), F.sum(F.xxhash64("a", "b").cast("decimal(20,0)"))).first())


def confirm(pairs: DataFrame, sets: DataFrame, percent: int) -> DataFrame:
    """Pairs (a, b) whose full sets have 100 |A n B| >= percent |A u B|. `sets`: c, n, shingles."""
    one = sets.select(F.col("c").alias("a"), F.col("n").alias("na"), F.col("shingles").alias("sa"))
    two = sets.select(F.col("c").alias("b"), F.col("n").alias("nb"), F.col("shingles").alias("sb"))
    both = pairs.join(one, "a").join(two, "b").withColumn("i", F.size(F.array_intersect("sa", "sb")))
    return both.where(100 * F.col("i") >= percent * (F.col("na") + F.col("nb") - F.col("i"))).select("a", "b")


def candidates(sets: DataFrame, percent: int) -> DataFrame:
    """Pairs (a, b) of different roots that full sets can still link: an exact prefix join (Xiao et al., 2008).

    Shingles are put in one order, rare ones first. Two sets with the wanted similarity meet in a shingle so early in both that
    enough shingles follow it; other pairs are never made. `sets`: c, n, shingles, root.
    """
    # Tokens travel with short names of their class and root; pairs get the full names back.
    named = sets.select(F.xxhash64("c").alias("c8"), "c", "n", "root")
    tokens = sets.select(F.xxhash64("c").alias("c8"), F.xxhash64("root").alias("r8"), F.explode("shingles").alias("t"))
    # A shingle of one component only proposes no pair, but it takes its place in the order.
    rare = tokens.groupBy("t").agg(F.count("*").alias("df"), (F.min("r8") != F.max("r8")).alias("meets"))
    placed = tokens.select("c8", "t").join(rare, "t").groupBy("c8").agg(F.array_sort(F.collect_list(F.struct("df", "t", "meets"))).alias("order"))
    heads = placed.select("c8", F.size("order").alias("n"), F.posexplode("order").alias("pos", "x")).where(F.col("x.meets") & ((F.col("n") - F.col("pos")) * 100 >= F.col("n") * percent))
    heads = cut(heads.select("c8", "pos", F.col("x.t").alias("t")).join(named, "c8").select("c", "n", "root", "pos", "t"))
    one = heads.select("t", F.col("c").alias("a"), F.col("n").alias("na"), F.col("root").alias("ra"), F.col("pos").alias("pa"))
    two = heads.select("t", F.col("c").alias("b"), F.col("n").alias("nb"), F.col("root").alias("rb"), F.col("pos").alias("pb"))
    enough = F.least(F.col("na") - F.col("pa"), F.col("nb") - F.col("pb")) * (100 + percent) >= (F.col("na") + F.col("nb")) * percent
    return one.join(two, (one["t"] == two["t"]) & (F.col("a") < F.col("b")) & (F.col("ra") != F.col("rb")) & enough).select("a", "b").distinct()


def _mixed(buckets: DataFrame, roots: DataFrame) -> DataFrame:
    """The buckets that hold more than one component, with the root of each class."""
    placed = buckets.join(roots, F.col("c") == F.col("node"), "left").select("band", "key", "c", "n", F.coalesce("root", "c").alias("root"))
    placed = cut(placed)
    # Written first, so that the join below stands alone in its stage and a hot bucket can be split.
    mixed = cut(placed.groupBy("band", "key").agg(F.min("root").alias("r0"), F.max("root").alias("r1")).where("r0 <> r1").select("band", "key"))
    return placed.join(mixed, ["band", "key"], "left_semi")


def components(docs: DataFrame, shingle: int = 5, percent: int = 80, permutations: int = PERMUTATIONS, bands: int = BANDS, width: int = WIDTH, id_col: str = "doc_id", text_col: str = "text") -> DataFrame:
    """One row per document: id, k (row key), n_shingles, component_id, kept."""
    kind = docs.schema[id_col].dataType.simpleString()
    keyed = docs.select(F.col(id_col).alias("id"), F.xxhash64(F.col(text_col).cast("binary"), F.col(id_col)).alias("k"), F.col(text_col).cast("binary").alias("text"))
    made = keyed.mapInArrow(freed(_signatures(shingle, permutations, bands, width)), f"id {kind}, k long, n long, digest binary, bands array<long>")
    light = cut(made)
    classes = light.where("n > 0").groupBy("digest").agg(F.min(F.struct("k", "n", "bands")).alias("one")).select(F.col("digest").alias("c"), "one.k", "one.n", "one.bands")
    spread = classes.select("c", F.col("k").alias("row"), "n", F.posexplode("bands").alias("band", "key")).withColumn("k", F.xxhash64("key", "band"))
    full = cut(spread.groupBy("k").agg(F.count("*").alias("m")).where("m > 1").select("k"))
    # Only classes that share a band are shuffled with their names.
    shared = thin(spread.select("k", "c", "row", "n", "band"), full).join(full, "k", "left_semi")
    buckets = cut(shared.select(F.col("k").alias("key"), "band", "c", F.col("row").alias("k"), "n"))
    names = buckets.select("c", "k").distinct()
    wanted = thin(keyed.where("text is not null"), names).mapInArrow(freed(_full_sets(shingle)), "c binary, n long, shingles array<long>")
    sets = cut(wanted.join(names.select("c"), "c", "left_semi").dropDuplicates(["c"]))

    # First a few bands, which join most of a large group; then what still meets in any band.
    roots = None
    for least_band in (bands - bands // HUB_SHARE, 0):
        placed = _mixed(buckets, roots) if roots is not None else buckets.withColumn("root", F.col("c"))
        placed = placed.where(F.col("band") >= least_band)
        hubs = cut(placed.groupBy("band", "key").agg(F.min_by(F.struct("c", "n", "root"), F.xxhash64("c", "band", F.lit(least_band))).alias("hub")))
        near = F.least("n", "hub.n") * 100 >= F.greatest("n", "hub.n") * percent
        pairs = placed.join(hubs, ["band", "key"]).where((F.col("hub.root") != F.col("root")) & near).select(F.least("c", "hub.c").alias("a"), F.greatest("c", "hub.c").alias("b")).distinct()
        edges = confirm(pairs, sets, percent)
        roots, _ = connect(edges if roots is None else edges.unionByName(roots.select(F.col("root").alias("a"), F.col("node").alias("b"))))
    still = _mixed(buckets, roots).select("c", "root").distinct()
    more = confirm(candidates(sets.join(still, "c"), percent), sets, percent)
    roots, _ = connect(more.unionByName(roots.select(F.col("root").alias("a"), F.col("node").alias("b"))))
    rooted = light.join(roots, F.col("digest") == F.col("node"), "left").select("id", "k", "n", F.coalesce("root", "digest").alias("root"))
    least = cut(rooted.where("n > 0").groupBy("root").agg(F.min("id").alias("component")))
    component = F.when(F.col("n") > 0, F.col("component")).otherwise(F.col("id"))
    out = rooted.join(least, "root", "left").select("id", "k", "n", component.alias("component"))
    return out.select(F.col("id").alias(id_col), "k", F.col("n").alias("n_shingles"), F.col("component").alias("component_id"), F.coalesce(F.col("id") == F.col("component"), F.lit(False)).alias("kept"))


def keep_one(docs: DataFrame, shingle: int = 5, percent: int = 80, id_col: str = "doc_id", text_col: str = "text") -> DataFrame:
    """The rows of `docs` less near-duplicates: of each component its smallest id stays, one row of it. Rows without a word all stay."""
    found = settle(lambda: components(docs, shingle, percent, id_col=id_col, text_col=text_col))
    linked = found.where("n_shingles > 0 and component_id is not null")
    chosen = linked.where("kept").groupBy("component_id").agg(F.min("k").alias("k"))
    # What becomes of rows by key: all others stay. A chosen row that is repeated stays once.
    fate = linked.groupBy("k").agg(F.count("*").alias("m")).join(chosen.select("k", F.lit(True).alias("chosen")), "k", "left")
    fate = cut(fate.where("chosen is null or m > 1").select("k", F.coalesce("chosen", F.lit(False)).alias("once")))
    drop_cut(found)
    row = F.struct(*[F.col(f"`{c}`") for c in docs.columns]).alias("row")
    rows = settled(docs.select(row, F.xxhash64(F.col(text_col).cast("binary"), F.col(id_col)).alias("k")))
    # Only rows that may go are shuffled.
    touched = may_hold(fate.select("k"))
    met = rows.where(touched).join(fate, "k", "left")
    once = met.where("once").groupBy("k").agg(F.any_value("row").alias("row"))
    kept = rows.where(~touched).select("row").unionByName(met.where("once is null").select("row")).unionByName(once.select("row"))
    return kept.select(*[F.col("row").getField(c).alias(c) for c in docs.columns])


def op8_minmax(spark: SparkSession, sf_dir: str) -> DataFrame:
    """Components of documents linked at 0.85 on three-word shingles."""
    return components(table(spark, sf_dir, "documents"), shingle=3, percent=85).select("doc_id", "n_shingles", "component_id", "kept")
