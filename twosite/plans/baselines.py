"""What the methods are compared with: copying, pre-loading, serial federation, pushdown only, co-partitioning, exact reduction, Spark's own plan, brute force."""

from __future__ import annotations

import uuid

from pyspark.sql import DataFrame
from pyspark.sql import functions as F

from twosite.model import Cluster, JoinQuery, as_column
from twosite.plans.algorithms import db_side_join
from twosite.plans.planner import PLAIN, JoinRun, aggregate, finish, localize, settings, shared_path, until_exit
from twosite.transfer import Ledger, ship_by_hash


def replicate_db_to_lake(q: JoinQuery, cluster: Cluster = Cluster()) -> JoinRun:
    """Copy the whole database table to the lake, then join there. The copy is as old as its last load."""
    spark, ledger = q.db.df.sparkSession, Ledger()
    path = shared_path(spark, "copy")
    ledger.track(q.db.df, "db_to_lake").write.parquet(path)
    copied = q.swap_tables(db=spark.read.schema(q.db.df.schema).parquet(until_exit(spark, path)))
    lake = ship_by_hash(ledger.track(localize(copied, copied.lake), "lake_shuffle"), q.keys, cluster.lake_workers)
    t = ship_by_hash(localize(copied, copied.db), q.keys, cluster.lake_workers)
    return JoinRun("replicate", finish(q, t, lake, ledger), ledger, ["whole database table to the lake", "join in the lake"])


def preload_lake_to_db(q: JoinQuery, cluster: Cluster = Cluster()) -> JoinRun:
    """Load the whole lake table into the database, then join there."""
    spark, ledger = q.lake.df.sparkSession, Ledger()
    path = shared_path(spark, "load")
    ledger.track(q.lake.df, "lake_to_db").write.parquet(path)
    loaded = q.swap_tables(lake=spark.read.schema(q.lake.df.schema).parquet(until_exit(spark, path)))
    t, lake = localize(loaded, loaded.db), localize(loaded, loaded.lake)
    return JoinRun("preload", finish(q, t, lake, ledger), ledger, ["whole lake table to the database", "join in the database"])


def serial_federation(q: JoinQuery) -> JoinRun:
    """One connection: the localised lake rows pass through a single task."""
    ledger = Ledger()
    lake = ledger.track(localize(q, q.lake), "lake_to_db").coalesce(1)
    return JoinRun("serial", finish(q, localize(q, q.db), lake, ledger), ledger, ["lake rows over one connection", "join in the database"])


def pushdown_only(q: JoinQuery, cluster: Cluster = Cluster()) -> JoinRun:
    """Selection and projection go to the lake, the join never does."""
    run = db_side_join(q, cluster)
    run.algorithm = "pushdown_only"
    return run


def copartitioned_join(q: JoinQuery, buckets: int = 8) -> JoinRun:
    """Both tables bucketed and sorted on the key beforehand: a join without an exchange."""
    spark, names = q.db.df.sparkSession, []
    for df in (localize(q, q.db), localize(q, q.lake)):
        name = f"bucketed_{uuid.uuid4().hex[:12]}"
        df.write.bucketBy(buckets, *q.keys).sortBy(*q.keys).format("parquet").option("path", shared_path(spark, name)).saveAsTable(name)
        names.append(name)
    ledger = Ledger()
    t, lake = (spark.table(n) for n in names)
    return JoinRun("copartitioned", finish(q, t, lake, ledger, "merge", "db"), ledger, ["both sides bucketed on the key", "join without exchange"])


def semijoin_reduce(q: JoinQuery, cluster: Cluster = Cluster()) -> JoinRun:
    """Exact reduction both ways by the key sets: what filters without false positives would leave."""
    ledger = Ledger()
    t, lake = localize(q, q.db), localize(q, q.lake)
    if q.may_reduce_lake:
        lake = lake.join(t.select(*q.keys).distinct(), q.keys, "left_semi")
    if q.may_reduce_db:
        t = t.join(lake.select(*q.keys).distinct(), q.keys, "left_semi")
    lake = ship_by_hash(ledger.track(lake, "lake_shuffle"), q.keys, cluster.lake_workers)
    t = ship_by_hash(ledger.track(t, "db_to_lake"), q.keys, cluster.lake_workers)
    return JoinRun("semijoin", finish(q, t, lake, ledger), ledger, ["key sets both ways", "join in the lake"])


def native_join(q: JoinQuery, runtime_filter: bool = False) -> JoinRun:
    """Spark's own plan, with or without its one-way runtime filter."""
    ledger = Ledger()
    spark = q.db.df.sparkSession
    wanted = {"spark__sql__optimizer__runtime__bloomFilter__enabled": "true", "spark__sql__optimizer__runtime__bloomFilter__applicationSideScanSizeThreshold": "0"} if runtime_filter else PLAIN
    with settings(spark, **wanted):
        out = finish(q, localize(q, q.db), localize(q, q.lake), ledger)
        out._jdf.queryExecution().executedPlan()  # planned under these settings
    return JoinRun("native_runtime_filter" if runtime_filter else "native", out, ledger, ["Spark's own plan"])


def brute_force(q: JoinQuery) -> DataFrame:
    """Every pair, filtered. For small tables and inner joins only."""
    t, lake = localize(q, q.db), localize(q, q.lake).withColumnsRenamed({k: f"{k}_lake" for k in q.keys})
    pairs = t.crossJoin(lake)
    for k in q.keys:
        pairs = pairs.where(F.col(k) == F.col(f"{k}_lake"))
    if q.post_pred is not None:
        pairs = pairs.where(as_column(q.post_pred))
    return aggregate(q, pairs)
