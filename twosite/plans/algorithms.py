"""The join methods: database-side, broadcast, repartition, each plain or filtered, and zigzag with filters both ways."""

from __future__ import annotations

from pyspark import StorageLevel
from pyspark.sql import DataFrame
from pyspark.sql import functions as F

from twosite.bloom import BloomSpec, key_of
from twosite.model import Cluster, JoinQuery
from twosite.plans.planner import JoinRun, combined, filter_on, finish, localize, reaccess_db, walk
from twosite.transfer import Ledger, ship_all, ship_by_hash, ship_grouped

#: Hints by the strategy of the final join.
STRATEGIES = {"auto": (None, "auto"), "broadcast_db": ("broadcast", "db"), "broadcast_lake": ("broadcast", "lake"), "repartition": ("shuffle_hash", "db"), "sort_merge": ("merge", "db"), "hash": ("shuffle_hash", "lake")}


#: Bytes of localised rows that are broadcast at most.
BROADCAST_BYTES = 25 << 20


def _note_filter(ledger: Ledger, spec: BloomSpec, builders: int, readers: int) -> None:
    """Bytes of a filter that is used: each builder's partial one to the merger, the global one to each worker that reads it."""
    ledger.note("filter_build_bytes", builders * spec.bytes)
    ledger.note("filter_sent_bytes", readers * spec.bytes)
    ledger.note("filter_bytes", (builders + readers) * spec.bytes)


def default_spec(q: JoinQuery, t: DataFrame) -> BloomSpec:
    """Eight bits for each key of the localised database rows, by an estimate of their number."""
    return BloomSpec.for_keys(t.agg(F.approx_count_distinct(key_of(q.keys))).first()[0])


def small_enough(df: DataFrame, most_bytes: int) -> bool:
    """Whether all rows of a frame, measured, may be broadcast."""
    from twosite.plans.measures import frame_bytes

    return frame_bytes(df) <= most_bytes


def db_side_join(
    q: JoinQuery, cluster: Cluster = Cluster(), bloom: BloomSpec | None = None, final: str = "auto", db_hash_exposed: bool = False, reaccess: str = "rescan", covering: DataFrame | None = None,
    size_hint: int | None = None, arrival: str = "direct", most_bytes: int = BROADCAST_BYTES, over: str = "refuse",
) -> JoinRun:
    """The lake sends its localised rows to the database, which joins. With a filter, the lake scan drops rows without a partner first.

    Unless the database's hash is known outside, the database shuffles again what arrives, or broadcasts, as `final` says. With `auto`, `size_hint` (bytes expected
    from the lake) picks the broadcast of few lake rows beforehand if their measured bytes allow it; without it, sizes at run time decide. A side that `final` broadcasts is measured first.
    `over`: what becomes of such a broadcast above `most_bytes`; `refuse`, an error, `auto`, sizes at run time decide as without it, so the rows are shuffled and joined whatever their number.
    `arrival`: `direct`, the exchange of the join takes rows from the scan; `grouped`, each database worker first gets the rows of its group of lake workers.
    """
    if arrival not in ("direct", "grouped"):
        raise ValueError("arrival is direct or grouped")
    if over not in ("refuse", "auto"):
        raise ValueError("over is refuse or auto")
    ledger, held, stages = Ledger(), [], []
    t, lake = localize(q, q.db), localize(q, q.lake)
    if bloom is not None and q.may_reduce_lake:
        build, t, held = reaccess_db(q, t, reaccess, covering)
        lake = filter_on(build, q, bloom).apply(lake, key_of(q.keys))
        _note_filter(ledger, bloom, cluster.db_workers, cluster.lake_workers)
        stages += ["filter on database keys", "filter to the lake"]
    if final == "auto" and size_hint is not None and size_hint <= most_bytes and q.how in ("inner", "keep_db") and small_enough(lake, most_bytes):
        final = "broadcast_lake"
    elif final in ("broadcast_db", "broadcast_lake") and not small_enough(t if final == "broadcast_db" else lake, most_bytes):
        if over == "refuse":
            raise ValueError(f"{final}: over {most_bytes} bytes to each worker")
        final = "auto"
    lake = ledger.track(lake, "lake_to_db")
    hint, build_side = STRATEGIES[final]
    done: list[DataFrame] = []
    if db_hash_exposed:
        lake, t = ship_by_hash(lake, q.keys, cluster.db_workers), ship_by_hash(t, q.keys, cluster.db_workers)
        hint, build_side = "shuffle_hash", "db"
    else:
        if arrival == "grouped":
            lake = ship_grouped(lake, cluster)
        if final not in ("broadcast_db", "broadcast_lake"):
            # With `auto` only the executed plan tells whether the database shuffled once more.
            shuffled = (lambda: not _broadcasts(done[0])) if final == "auto" else None
            lake, t = ledger.track(lake, "db_shuffle", when=shuffled), ledger.track(t, "db_shuffle", when=shuffled)
    stages += [f"lake rows to the database ({arrival})", f"join in the database ({final})", "aggregate"]
    done.append(finish(q, t, lake, ledger, hint, build_side))
    return JoinRun("db_bloom" if bloom else "db", done[0], ledger, stages, held)


def _broadcasts(df: DataFrame) -> bool:
    """Whether the join of the executed plan took a broadcast side."""
    return any(name.startswith("BroadcastHashJoin") for name, _ in walk(df._jdf.queryExecution().executedPlan()))


def lake_broadcast_join(q: JoinQuery, cluster: Cluster = Cluster(), fanout: str = "direct", most_bytes: int = BROADCAST_BYTES) -> JoinRun:
    """Every lake worker gets all localised database rows and joins its own blocks. Only where these rows are few: their bytes are measured, and `most_bytes` is the limit.

    `direct`: each copy crosses between the sites. `relay`: one copy crosses, the lake passes it on.
    """
    if fanout not in ("direct", "relay"):
        raise ValueError("fan-out is direct or relay")
    ledger = Ledger()
    t, lake = localize(q, q.db), localize(q, q.lake)
    if q.how in ("keep_db", "keep_both"):
        raise ValueError("a broadcast database side cannot be the one that is kept")
    if not small_enough(t, most_bytes):
        raise ValueError(f"over {most_bytes} bytes to each worker")
    if fanout == "direct":
        t = ledger.track(t, "db_to_lake", cluster.lake_workers)
    else:
        t = ledger.track(ledger.track(t, "db_to_lake"), "lake_shuffle", cluster.lake_workers - 1)
    return JoinRun("broadcast", finish(q, ship_all(t), lake, ledger), ledger, [f"database rows to every lake worker ({fanout})", "join with the scan", "aggregate"])


def lake_repartition_join(q: JoinQuery, cluster: Cluster = Cluster(), bloom: BloomSpec | None = None, build: str = "auto", join_impl: str = "auto", reaccess: str = "rescan", covering: DataFrame | None = None) -> JoinRun:
    """Both sides meet on lake workers by one shared hash, so what crosses is not shuffled again. With a filter, the scan reduces the lake first."""
    ledger, held, stages = Ledger(), [], []
    t, lake = localize(q, q.db), localize(q, q.lake)
    if bloom is not None and q.may_reduce_lake:
        source, t, held = reaccess_db(q, t, reaccess, covering)
        lake = filter_on(source, q, bloom).apply(lake, key_of(q.keys))
        _note_filter(ledger, bloom, cluster.db_workers, cluster.lake_workers)
        stages += ["filter on database keys", "filter to the lake"]
    lake = ship_by_hash(ledger.track(lake, "lake_shuffle"), q.keys, cluster.lake_workers)
    t = ship_by_hash(ledger.track(t, "db_to_lake"), q.keys, cluster.lake_workers)
    hint, side = local_join(build, join_impl)
    stages += ["lake shuffle and database rows by the shared hash", "join", "aggregate"]
    return JoinRun("repartition_bloom" if bloom else "repartition", finish(q, t, lake, ledger, hint, side), ledger, stages, held)


def local_join(build: str, impl: str) -> tuple[str | None, str]:
    """Hint and side for the join on one worker: hash tables need memory, sort-merge spills."""
    if impl == "sort_merge":
        return "merge", "db"
    if impl == "hash" or build != "auto":
        return "shuffle_hash", "lake" if build == "auto" else build
    return None, "auto"


def zigzag_join(
    q: JoinQuery, cluster: Cluster = Cluster(), bloom_db: BloomSpec | None = None, bloom_lake: BloomSpec | None = None,
    reaccess: str = "rescan", build: str = "auto", join_impl: str = "auto", covering: DataFrame | None = None, to_lake: bool = True, deliver_to: str | None = None, combine: bool = False, keep: str = "disk",
) -> JoinRun:
    """Filters both ways: database keys reduce the lake, the reduced lake's keys reduce the database rows, and both meet on lake workers.

    What the first filter leaves of the lake is shuffled by the shared hash. `keep` says how the second filter and the join both get at it: `disk`, the shuffled rows are
    persisted and the lake is scanned once; `overlap`, the filter is built from a scan of its own of the key columns while the lake is being shuffled, and the database filters its
    rows meanwhile: a narrow second scan against a written copy, which pays on columns and not on text.
    `to_lake=False` leaves out the first filter (an ablation). `combine` counts equal lake rows before the shuffle. Without a spec, filters are sized by the database keys.
    """
    if keep not in ("disk", "overlap"):
        raise ValueError("keep is disk or overlap")
    ledger, stages = Ledger(), []
    t, lake = localize(q, q.db), localize(q, q.lake)
    bloom_db = bloom_db or default_spec(q, t)
    bloom_lake = bloom_lake or bloom_db
    source, t, held = reaccess_db(q, t, reaccess, covering)
    if to_lake and q.may_reduce_lake:
        lake = filter_on(source, q, bloom_db).apply(lake, key_of(q.keys))
        _note_filter(ledger, bloom_db, cluster.db_workers, cluster.lake_workers)
        stages += ["filter on database keys", "filter to the lake"]
    if combine:
        q, lake = combined(q, lake)
        stages.append("equal lake rows combined")
    scanned = lake
    lake = ship_by_hash(ledger.track(lake, "lake_shuffle"), q.keys, cluster.lake_workers)
    if keep == "disk":
        lake = lake.persist(StorageLevel.DISK_ONLY)
        held = [*held, lake]
    stages.append({"disk": "lake scan and shuffle, kept on disk", "overlap": "lake scan and shuffle, beside a scan of its keys"}[keep])
    if q.may_reduce_db:
        t = filter_on(lake if keep == "disk" else scanned, q, bloom_lake).apply(t, key_of(q.keys))
        _note_filter(ledger, bloom_lake, cluster.lake_workers, cluster.db_workers)
        stages += ["filter on the lake's keys", "filter to the database"]
    t = ship_by_hash(ledger.track(t, "db_to_lake"), q.keys, cluster.lake_workers)
    hint, side = local_join(build, join_impl)
    stages += ["reduced database rows by the shared hash", "join", "aggregate"]
    return JoinRun("zigzag", finish(q, t, lake, ledger, hint, side, deliver_to), ledger, stages, held)


def zigzag_db_final(q: JoinQuery, cluster: Cluster = Cluster(), bloom_db: BloomSpec | None = None, bloom_lake: BloomSpec | None = None, final: str = "auto") -> JoinRun:
    """Filters both ways with the join in the database. The lake is scanned twice, once for its filter and once for its rows."""
    ledger = Ledger()
    t, lake = localize(q, q.db), localize(q, q.lake)
    bloom_db = bloom_db or default_spec(q, t)
    bloom_lake = bloom_lake or bloom_db
    if q.may_reduce_db:
        t = filter_on(lake, q, bloom_lake).apply(t, key_of(q.keys))
        _note_filter(ledger, bloom_lake, cluster.lake_workers, cluster.db_workers)
    if q.may_reduce_lake:
        lake = filter_on(t, q, bloom_db).apply(lake, key_of(q.keys))
        _note_filter(ledger, bloom_db, cluster.db_workers, cluster.lake_workers)
    hint, side = STRATEGIES[final]
    done: list[DataFrame] = []
    shuffled = (lambda: not _broadcasts(done[0])) if final == "auto" else (lambda: final not in ("broadcast_db", "broadcast_lake"))
    lake, t = ledger.track(ledger.track(lake, "lake_to_db"), "db_shuffle", when=shuffled), ledger.track(t, "db_shuffle", when=shuffled)
    stages = ["first lake scan: filter on the lake's keys", "reduced database rows", "filter to the lake", "second lake scan", "join in the database", "aggregate"]
    done.append(finish(q, t, lake, ledger, hint, side))
    return JoinRun("zigzag_db_final", done[0], ledger, stages)
