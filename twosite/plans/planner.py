"""Steps that the methods share: localisation, re-access, materialisation, final join and aggregation."""

from __future__ import annotations

import re
import uuid
from contextlib import contextmanager
from dataclasses import dataclass, field, replace

from pyspark import StorageLevel
from pyspark.sql import DataFrame, SparkSession
from pyspark.sql import functions as F

from twosite.bloom import Bloom, BloomSpec, key_of
from twosite.model import JOINS, JoinQuery, TwoSiteTable, as_column
from twosite.transfer import Ledger, deliver


@dataclass
class JoinRun:
    """Outcome of a method: lazy result, ledger, the steps taken, and what to give back after the action."""

    algorithm: str
    result: DataFrame
    ledger: Ledger
    stages: list[str] = field(default_factory=list)
    held: list[DataFrame] = field(default_factory=list)

    def collect(self) -> list:
        """Run, then release what was persisted."""
        try:
            return self.result.collect()
        finally:
            self.release()

    def release(self) -> None:
        for df in self.held:
            df.unpersist()

    def settled(self) -> DataFrame:
        """The result as a frame that holds nothing: as it is where nothing was persisted, else written to the shared folder."""
        if not self.held:
            return self.result
        spark, path = self.result.sparkSession, shared_path(self.result.sparkSession, "result")
        try:
            self.result.write.parquet(path)
        finally:
            self.release()
        return spark.read.schema(self.result.schema).parquet(until_exit(spark, path))

    def nodes(self) -> list[tuple[str, str]]:
        """Name and description of each node of the plan that ran, or will run, subqueries included; what is reused counts where it is made."""
        return walk(self.result._jdf.queryExecution().executedPlan())

    def explain(self, mode: str = "formatted") -> str:
        """The executed plan with the steps before it."""
        text = self.result.sparkSession._jvm.org.apache.spark.sql.execution.ExplainMode.fromString(mode)
        plan = self.result._jdf.queryExecution().explainString(text)
        return "\n".join([f"{self.algorithm}: " + " -> ".join(self.stages), plan])


def walk(plan, persisted: set[int] | None = None) -> list[tuple[str, str]]:
    """Nodes of a physical plan: stages and adaptive plans are entered, reused exchanges and subqueries are not, and persisted tables once."""
    persisted = set() if persisted is None else persisted
    kind = plan.getClass().getSimpleName()
    if kind == "AdaptiveSparkPlanExec":
        return walk(plan.executedPlan(), persisted)
    if kind.endswith("QueryStageExec"):
        return walk(plan.plan(), persisted)
    if kind.startswith("Reused"):
        return [(plan.nodeName(), plan.nodeName())]
    out = [(plan.nodeName(), plan.simpleString(2000))]
    if kind == "InMemoryTableScanExec":
        made = plan.relation().cachedPlan()
        if made.id() in persisted:
            return out
        persisted.add(made.id())
        return out + walk(made, persisted)
    for group in (plan.children(), plan.subqueries()):
        for i in range(group.size()):
            out += walk(group.apply(i), persisted)
    return out


def localize(q: JoinQuery, table: TwoSiteTable) -> DataFrame:
    """Local predicate and projection. Keys are named alike on both sides; for an inner join, rows with a null key go."""
    is_db = table is q.db
    pred, cols, place = (q.db_pred, q.db_cols, 0) if is_db else (q.lake_pred, q.lake_cols, 1)
    df = table.df if pred is None else table.df.where(as_column(pred))
    out = df.select(*[F.expr(pair[place]).alias(k) for k, pair in zip(q.keys, q.on, strict=True)], *[F.expr(e).alias(n) for n, e in cols.items()])
    if (q.may_reduce_db if is_db else q.may_reduce_lake):
        for k in q.keys:
            out = out.where(F.col(k).isNotNull())
    return out


def filter_on(df: DataFrame, q: JoinQuery, spec: BloomSpec) -> Bloom:
    """Filter over the join keys of a localised frame."""
    return Bloom(df.select(*q.keys), key_of(q.keys), spec)


def reaccess_db(q: JoinQuery, t: DataFrame, how: str, covering: DataFrame | None = None) -> tuple[DataFrame, DataFrame, list[DataFrame]]:
    """The localised database table for its two uses: (for the filter, for the join, what to release).

    `materialize`: written once to local disks. `index`: the filter reads a narrow sorted copy that covers keys and predicate columns. `rescan`: read twice.
    """
    if how == "materialize":
        t = t.persist(StorageLevel.DISK_ONLY)
        return t, t, [t]
    if how == "index":
        if covering is None:
            raise ValueError("index re-access needs the covering copy")
        return _narrow(q, covering), t, []
    if how == "rescan":
        return t, t, []
    raise ValueError("re-access is materialize, index or rescan")


def _narrow(q: JoinQuery, covering: DataFrame) -> DataFrame:
    """Keys of the localised database table from a copy that has only the key and predicate columns."""
    df = covering if q.db_pred is None else covering.where(as_column(q.db_pred))
    return df.select(*[F.expr(pair[0]).alias(k) for k, pair in zip(q.keys, q.on, strict=True)])


def joined(q: JoinQuery, t: DataFrame, lake: DataFrame, hint: str | None = None, build: str = "auto") -> DataFrame:
    """Equi-join with the cross-table predicate inside the join, and the group columns and aggregate inputs after it."""
    if hint:
        t, lake = (t.hint(hint), lake) if build == "db" else (t, lake.hint(hint)) if build == "lake" else (t.hint(hint), lake)
    right = lake.withColumnsRenamed({k: f"{k}_lake" for k in q.keys})
    condition = F.lit(True)
    for k in q.keys:
        condition = condition & (F.col(k) == F.col(f"{k}_lake"))
    if q.post_pred is not None:
        condition = condition & as_column(q.post_pred)
    return t.join(right, condition, JOINS[q.how])


def aggregate(q: JoinQuery, df: DataFrame) -> DataFrame:
    """Partial aggregation where the join ran, then the final one; both by Catalyst."""
    groups = [F.expr(e).alias(n) for n, e in q.group_by.items()]
    return df.groupBy(*groups).agg(*[F.expr(e).alias(n) for n, e in q.aggs.items()])


def finish(q: JoinQuery, t: DataFrame, lake: DataFrame, ledger: Ledger, hint: str | None = None, build: str = "auto", deliver_to: str | None = None) -> DataFrame:
    out = aggregate(q, joined(q, t, lake, hint, build))
    return deliver(out, ledger) if deliver_to == "db" else ledger.track(out, "result")


def combined(q: JoinQuery, lake: DataFrame) -> tuple[JoinQuery, DataFrame]:
    """For queries that only count: equal lake rows become one with their number before the shuffle, and the count becomes its sum."""
    if q.how != "inner" or any(re.sub(r"\s", "", a).lower() not in ("count(*)", "count(1)") for a in q.aggs.values()):
        raise ValueError("rows can be combined beforehand only for counts of an inner join")
    rows = lake.groupBy(*lake.columns).agg(F.count(F.lit(1)).alias("times"))
    return replace(q, lake_cols={**q.lake_cols, "times": "times"}, aggs={n: "sum(times)" for n in q.aggs}), rows


@contextmanager
def settings(spark: SparkSession, **values: str):
    """Runtime settings for plans made inside; names with __ for dots."""
    before = {}
    for name, value in values.items():
        name = name.replace("__", ".")
        before[name] = spark.conf.get(name, None)
        spark.conf.set(name, value)
    try:
        yield
    finally:
        for name, value in before.items():
            spark.conf.unset(name) if value is None else spark.conf.set(name, value)


#: A plan without the session's own one-way runtime filter, so that a plain method stays plain.
PLAIN = {"spark__sql__optimizer__runtime__bloomFilter__enabled": "false"}

#: A plan that keeps what stands below a join that comes out empty, so that its edges are counted.
KEEP_EMPTY = {"spark__sql__adaptive__optimizer__excludedRules": "org.apache.spark.sql.execution.adaptive.AQEPropagateEmptyRelation"}

#: For a local session that names no shared folder, as in tests.
FALLBACK_DIR = "/tmp/checkpoints"


def shared_path(spark: SparkSession, name: str) -> str:
    """A new path in the folder that driver and executors share. A cluster must name one."""
    folder = spark.conf.get("spark.checkpoint.dir", None)
    if not folder and not re.match(r"local(\[|$)", spark.sparkContext.master):
        raise ValueError("spark.checkpoint.dir must name a folder that driver and executors share")
    return f"{(folder or FALLBACK_DIR).rstrip('/')}/{name}-{uuid.uuid4().hex}"


def until_exit(spark: SparkSession, path: str) -> str:
    """A written path, to be deleted when the session's JVM ends."""
    hadoop = spark._jvm.org.apache.hadoop.fs.Path(path)
    hadoop.getFileSystem(spark._jsc.hadoopConfiguration()).deleteOnExit(hadoop)
    return path
