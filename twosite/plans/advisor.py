"""Choice of a method from measured selectivities and sizes: by rules with named thresholds, or by the traffic formulas."""

from __future__ import annotations

from dataclasses import dataclass, field

from pyspark.sql import functions as F

from twosite.bloom import BloomSpec, expected_fpr
from twosite.model import DB, LAKE, Cluster, JoinQuery
from twosite.plans.measures import join_key_selectivity
from twosite.plans.planner import localize
from twosite.transfer import row_bytes


@dataclass(frozen=True)
class Thresholds:
    """Fixed values of the published cluster of 30 workers; a key share of `full_share` or more counts as no reduction."""

    broadcast_sigma: float = 0.001
    broadcast_bytes: int = 25 << 20
    db_side_sigma: float = 0.01
    no_filter_sigma: float = 0.001
    no_filter_bytes: int = 1 << 30
    full_share: float = 0.9


@dataclass(frozen=True)
class Stats:
    """Tuples, bytes and distinct keys of both sides after localisation, with the shares that join."""

    rows_db: int
    rows_lake: int
    sigma_db: float
    sigma_lake: float
    bytes_db: int
    bytes_lake: int
    keys_db: int
    keys_lake: int
    keys_both: int

    @property
    def s_db(self) -> float:
        return self.keys_both / self.keys_db if self.keys_db else 0.0

    @property
    def s_lake(self) -> float:
        return self.keys_both / self.keys_lake if self.keys_lake else 0.0


@dataclass(frozen=True)
class Advice:
    algorithm: str
    reason: str
    costs: dict[str, float] = field(default_factory=dict)


#: Parts that keys are dealt into by hash, of which a sample takes some.
_PARTS = 1_000_000


def gather(q: JoinQuery, sample: float | None = None) -> Stats:
    """Measure both sides. `sample` looks at that share of the join keys, the same keys on both sides, so shares of tuples and of keys are estimated without bias, and
    tuples, bytes and keys are scaled up. Keys with very many rows make the estimate of tuples vary; the shares of keys do not depend on them."""
    t, lake = localize(q, q.db), localize(q, q.lake)
    sides = {DB: q.db.df, LAKE: q.lake.df}
    scale = 1.0
    if sample:
        scale = 1 / sample
        taken = lambda columns: F.pmod(F.xxhash64(*columns, F.lit(7)), F.lit(_PARTS)) < int(sample * _PARTS)
        kinds = [(f, dict(lake.dtypes)[k]) for k, f in zip(q.keys, t.select(*q.keys).columns, strict=True)]
        t = t.where(taken([F.col(k).cast(kind) for k, kind in kinds]))
        lake = lake.where(taken(q.keys))
        sides = {
            DB: q.db.df.where(taken([F.expr(pair[0]).cast(kind) for pair, (_, kind) in zip(q.on, kinds, strict=True)])),
            LAKE: q.lake.df.where(taken([F.expr(pair[1]) for pair in q.on])),
        }
    size = lambda df: df.agg(F.count(F.lit(1)).alias("n"), F.coalesce(F.sum(row_bytes(df)), F.lit(0)).alias("b")).first()
    a, b, keys = size(t), size(lake), join_key_selectivity(t, lake, q.keys).first()
    all_db, all_lake = sides[DB].count(), sides[LAKE].count()
    up = lambda x: round(x * scale)
    return Stats(up(a["n"]), up(b["n"]), a["n"] / max(1, all_db), b["n"] / max(1, all_lake), up(a["b"]), up(b["b"]), up(keys["keys_db"]), up(keys["keys_lake"]), up(keys["keys_both"]))


def traffic(s: Stats, cluster: Cluster, spec: BloomSpec) -> dict[str, dict[str, float]]:
    """Tuples on each edge and filter bytes of each method."""
    f_db, f_lake = expected_fpr(s.keys_db, spec.bits, spec.hashes), expected_fpr(s.keys_both, spec.bits, spec.hashes)
    lake2 = s.rows_lake * (s.s_lake + (1 - s.s_lake) * f_db)
    db2 = s.rows_db * (s.s_db + (1 - s.s_db) * f_lake)
    one_way = (cluster.db_workers + cluster.lake_workers) * spec.bytes
    return {
        "db": {"lake_to_db": s.rows_lake, "lake_scans": 1},
        "db_bloom": {"lake_to_db": lake2, "filter_bytes": one_way, "lake_scans": 1},
        "broadcast": {"db_to_lake": cluster.lake_workers * s.rows_db, "lake_scans": 1},
        "repartition": {"db_to_lake": s.rows_db, "lake_shuffle": s.rows_lake, "lake_scans": 1},
        "repartition_bloom": {"db_to_lake": s.rows_db, "lake_shuffle": lake2, "filter_bytes": one_way, "lake_scans": 1},
        "zigzag": {"db_to_lake": db2, "lake_shuffle": lake2, "filter_bytes": 2 * one_way, "lake_scans": 1},
        "zigzag_db_final": {"lake_to_db": lake2, "filter_bytes": 2 * one_way, "lake_scans": 2},
    }


def cost(edges: dict[str, float], s: Stats, link: float = 1.0, inside: float = 2.0) -> float:
    """Bytes over bandwidth: between the sites `link`, inside the lake `inside`, with what an extra scan reads."""
    db_row, lake_row = s.bytes_db / max(1, s.rows_db), s.bytes_lake / max(1, s.rows_lake)
    total = edges.get("lake_to_db", 0) * lake_row / link + edges.get("db_to_lake", 0) * db_row / link
    total += edges.get("lake_shuffle", 0) * lake_row / inside + edges.get("filter_bytes", 0) / link
    return total + (edges["lake_scans"] - 1) * s.bytes_lake / inside


def advise(s: Stats, cluster: Cluster = Cluster(), thresholds: Thresholds = Thresholds(), mode: str = "rules", spec: BloomSpec | None = None) -> Advice:
    """Rules in order: a small lake side joins in the database; a tiny database side is broadcast; filters are left out where they cannot reduce; else zigzag."""
    spec = spec or BloomSpec.for_keys(max(1, s.keys_db))
    costs = {n: cost(e, s) for n, e in traffic(s, cluster, spec).items()}
    if mode == "cost":
        best = min(costs, key=lambda n: (costs[n], n))
        return Advice(best, "least bytes over bandwidth", costs)
    h = thresholds
    if s.sigma_lake <= h.no_filter_sigma and s.bytes_lake < h.no_filter_bytes:
        return Advice("db", "few lake rows: a filter costs more than it saves", costs)
    if s.sigma_lake <= h.db_side_sigma:
        return Advice("db_bloom", "few lake rows: join in the database", costs)
    if s.sigma_db <= h.broadcast_sigma and s.bytes_db <= h.broadcast_bytes:
        return Advice("broadcast", "few database rows: send them to every worker", costs)
    if s.s_db >= h.full_share and s.s_lake >= h.full_share:
        return Advice("repartition", "nearly all keys join on both sides: filters cannot reduce", costs)
    if s.s_db >= h.full_share:
        return Advice("repartition_bloom", "nearly all database keys join: the second filter cannot reduce", costs)
    return Advice("zigzag", "both sides shrink", costs)
