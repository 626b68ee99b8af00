"""Exact top-k search by inner product with MaxScore pruning (Turtle and Flood, 1995), over shards.

A component is a term, a vector's value in it the weight of a posting; a shard holds its postings by term. In a shard each query term has a bound, the most that any vector of
the shard can add by it. Terms go by falling bound. Those whose bounds together cannot lift a vector to the threshold are non-essential: the others are traversed, and of the
vectors that can still compete the non-essential terms are probed, some at a time, until they fall out or are complete. Vectors come in growing
ranges; after each the threshold rises to the k-th best score so far, which makes more terms non-essential for the next. Shards share a first threshold: each
query's k-th best score among `SEED_ROWS` vectors of the whole table. Shards give their k best each, which are merged.

A task holds one shard and one block of queries, both of bounded size; shards and blocks grow in number with the table. Equal scores go to the smaller id, so pruning keeps ties.

Defined results: vectors that are null or hold a null or non-finite component take no part, nor do rows with a null id; a shorter vector counts as filled up with zeros;
rows that repeat a query's id are that query, not its candidates; repeated candidates count as rows each; scores beyond 64 bits are ranked exactly and shown as the nearest 64-bit number.
"""

from __future__ import annotations

import math
from fractions import Fraction

import numpy as np
import pyarrow as pa
from pyspark.sql import Column, DataFrame, SparkSession, Window
from pyspark.sql import functions as F

from twosite.llm.common import cut, table

SHARD_ROWS, QUERY_ROWS = 8192, 4096
#: Vectors of the whole table that set the first threshold; the first range of a shard, and how ranges grow; terms probed at once.
SEED_ROWS, RANGE, GROWTH, PROBE = 512, 256, 4, 16


def top_k(ids: np.ndarray, postings: np.ndarray, query_id: int, query: np.ndarray, k: int, high: np.ndarray, low: np.ndarray, threshold: float = -math.inf) -> list[tuple[int, int]]:
    """k best (score, id) of a shard for one query, less what is below `threshold`. `postings`: values by term; `high` and `low`: largest and least value of each term."""
    bounds = np.where(query > 0, query * high, query * low)
    terms = np.argsort(-np.abs(query) * (high - low), kind="stable")  # what a term can tell apart
    rest = np.concatenate((np.cumsum(bounds[terms][::-1])[::-1], [0]))  # most that terms from i on can add
    best, best_ids = np.empty(0), np.empty(0, ids.dtype)
    start, size = 0, RANGE
    while start < len(ids):
        stop = min(len(ids), start + size)
        # The essential terms: without them no vector reaches the threshold.
        essential = min(len(terms), max(1, int(np.searchsorted(-rest, -threshold, "right"))))
        scores = query[terms[:essential]] @ postings[terms[:essential], start:stop]
        alive = np.flatnonzero((scores + rest[essential] >= threshold) & (ids[start:stop] != query_id))
        scores = scores[alive]
        alive += start
        for at in range(essential, len(terms), PROBE):
            part = terms[at : at + PROBE]
            scores = scores + query[part] @ postings[np.ix_(part, alive)]
            still = scores + rest[min(at + PROBE, len(terms))] >= threshold
            alive, scores = alive[still], scores[still]
            if not len(alive):
                break
        best, best_ids = np.concatenate((best, scores)), np.concatenate((best_ids, ids[alive]))
        order = np.lexsort((best_ids, -best))[:k]
        best, best_ids = best[order], best_ids[order]
        if len(best) == k:
            threshold = max(threshold, best[-1])
        start, size = stop, size * GROWTH
    return [(int(s), int(i)) for s, i in zip(best, best_ids, strict=True)]


def _matrix(column: pa.ChunkedArray, width: int) -> np.ndarray:
    lists = column.combine_chunks()
    lists = lists.chunk(0) if isinstance(lists, pa.ChunkedArray) else lists
    sizes = np.diff(np.asarray(lists.offsets))
    values = np.asarray(lists.flatten(), np.float64)
    out = np.zeros((len(lists), width))
    if len(values):
        rows = np.repeat(np.arange(len(lists)), sizes)
        out[rows, np.arange(len(values)) - np.repeat(np.cumsum(sizes) - sizes, sizes)] = values
    return out


def _width(*columns: pa.ChunkedArray) -> int:
    import pyarrow.compute as pc

    return max(1, *(pc.max(pc.list_value_length(c)).as_py() or 0 for c in columns))


def _whole(values: np.ndarray, scale: float) -> np.ndarray:
    """floor(scale * x): doubles, or Python's integers where the product leaves them."""
    with np.errstate(over="ignore"):
        out = np.floor(scale * values)
    if np.isfinite(out).all():
        return out
    return np.array([[math.floor(p) if math.isfinite(p := scale * float(v)) else math.floor(Fraction(float(v)) * Fraction(scale)) for v in row] for row in values], object)


def _fits(x: np.ndarray, q: np.ndarray) -> bool:
    """Whether doubles add all products exactly."""
    return x.dtype != object and q.dtype != object and float(np.abs(x).max()) * float(np.abs(q).max()) * x.shape[1] < 2**53


def _shown(score: int) -> tuple[int, str | None]:
    """A score as a 64-bit number, and for one that is none a text that sorts as the score does."""
    if -(1 << 63) <= score < 1 << 63:
        return score, None
    return ((1 << 63) - 1 if score > 0 else -(1 << 63)), f"{score + (1 << 4097):x}"


def _search(k: int, scale: float):
    def run(vectors: pa.Table, queries: pa.Table) -> pa.Table:
        names = ["query_id", "vec_id", "score"]
        found: list[tuple] = []
        if vectors.num_rows and queries.num_rows:
            width = _width(vectors["v"], queries["v"])
            x, q = (_whole(_matrix(t["v"], width), scale) for t in (vectors, queries))
            ids = np.asarray(vectors["id"])
            if exact := not _fits(x, q):  # beyond what doubles add exactly
                x, q = (np.array([[int(v) for v in row] for row in m], object) for m in (x, q))
            else:
                postings, high, low = np.ascontiguousarray(x.T), x.max(0), x.min(0)
            for query_id, query, floor in zip(queries["id"].to_pylist(), q, queries["floor"].to_pylist(), strict=True):
                best = exact_top_k(ids, x, query_id, query, k) if exact else top_k(ids, postings, query_id, query, k, high, low, floor)
                found += [(query_id, i, *_shown(s)) for s, i in best]
        kinds = (pa.int64(), pa.int64(), pa.int64(), pa.string())
        return pa.table([pa.array([f[c] for f in found], kind) for c, kind in enumerate(kinds)], names=[*names, "order"])

    return run


def exact_top_k(ids, vectors, query_id, query, k):
    """Whole scores in Python's integers, for values too large for doubles."""
    scored = sorted((-int((row * query).sum()), int(i)) for i, row in zip(ids, vectors, strict=True) if i != query_id)
    return [(-s, i) for s, i in scored[:k]]


def _floors(seeds: pa.Table, k: int, scale: float):
    """Queries with their k-th best score among the seeds, from which all shards start."""

    def run(batches):
        for batch in batches:
            floors = np.full(batch.num_rows, -math.inf)
            if seeds.num_rows >= k and batch.num_rows:
                column = pa.chunked_array([batch.column(1)])
                width = _width(seeds["v"], column)
                x, q = _whole(_matrix(seeds["v"], width), scale), _whole(_matrix(column, width), scale)
                if _fits(x, q):
                    ids, own = np.asarray(seeds["id"]), batch.column(0).to_pylist()
                    for i, scores in enumerate(q @ x.T):
                        scores = scores[ids != own[i]]
                        if len(scores) >= k:
                            floors[i] = np.partition(scores, len(scores) - k)[len(scores) - k]
            yield pa.RecordBatch.from_arrays([batch.column(0), batch.column(1), pa.array(floors)], names=["id", "v", "floor"])

    return run


def usable(vector: Column) -> Column:
    """Neither null nor with a null or non-finite component."""
    bad = F.exists(vector, lambda x: x.isNull() | F.isnan(x.cast("double")) | (F.abs(x.cast("double")) == math.inf))
    return vector.isNotNull() & ~F.coalesce(bad, F.lit(True))


def search(vectors: DataFrame, queries: DataFrame, k: int = 5, scale: float = 256.0, shard_rows: int = SHARD_ROWS, query_rows: int = QUERY_ROWS) -> DataFrame:
    """query_id, rank, vec_id, score. Both inputs: id, v."""
    n, m = vectors.count(), queries.count()
    shards, blocks = max(1, math.ceil(n / shard_rows)), max(1, math.ceil(m / query_rows))
    seeds = vectors.select("id", "v").orderBy(F.xxhash64("id"), "id").limit(SEED_ROWS).toArrow()
    floored = queries.select("id", "v").mapInArrow(_floors(seeds, k, scale), f"id long, v {queries.schema['v'].dataType.simpleString()}, floor double")
    all_of = lambda count: F.explode(F.sequence(F.lit(0), F.lit(count - 1)))
    # Rows are dealt by their place, not by id, so that a repeated id is spread.
    left = vectors.select("id", "v", F.pmod(F.xxhash64(F.monotonically_increasing_id()), F.lit(shards)).cast("int").alias("shard")).select("*", all_of(blocks).alias("block"))
    right = floored.select("id", "v", "floor", F.pmod(F.xxhash64("id", F.lit(1)), F.lit(blocks)).cast("int").alias("block")).select("*", all_of(shards).alias("shard"))
    keys = ("shard", "block")
    found = left.groupBy(*keys).cogroup(right.groupBy(*keys)).applyInArrow(_search(k, scale), "query_id long, vec_id long, score long, order string")
    rank = F.row_number().over(Window.partitionBy("query_id").orderBy(F.desc("score"), F.desc("order"), "vec_id"))
    return found.withColumn("rank", rank).where(F.col("rank") <= k).select("query_id", "rank", "vec_id", "score")


def op6_maxscore(spark: SparkSession, sf_dir: str) -> DataFrame:
    """Five best rows of `embeddings` for each row whose id is divisible by 50."""
    rows = table(spark, sf_dir, "embeddings").select(F.col("vec_id").alias("id"), F.col("embedding").alias("v")).where(F.col("id").isNotNull() & usable(F.col("v")))
    rows = cut(rows)
    queries = rows.where(F.col("id") % 50 == 0).groupBy("id").agg(F.min("v").alias("v"))
    return search(rows, queries)


ORACLE = """
with v as (
  select vec_id, list_transform(embedding, lambda x: cast(floor(256 * cast(x as double)) as bigint)) as v from embeddings
  where vec_id is not null and embedding is not null and len(list_filter(embedding, lambda x: x is null or not isfinite(x))) = 0
), s as (
  select q.vec_id as query_id, c.vec_id, cast(list_sum(list_transform(list_zip(q.v, c.v), lambda p: p[1] * p[2])) as bigint) as score
  from v q join v c on q.vec_id % 50 = 0 and q.vec_id <> c.vec_id
), r as (
  select query_id, cast(row_number() over (partition by query_id order by score desc, vec_id) as integer) as rank, vec_id, score from s
)
select * from r where rank <= 5
"""
