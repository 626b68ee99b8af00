"""Movement between and inside the sites, and the ledger that counts it.

Both sites are one Spark cluster here, so wall time says little about a real link. The ledger counts every tuple that crosses or is shuffled, in the run itself.
"""

from __future__ import annotations

from collections.abc import Callable, Iterable

from pyspark.sql import DataFrame, Observation, SparkSession
from pyspark.sql import functions as F

from twosite.model import Cluster

#: Edges: lake to database, database to lake, among lake workers, among database workers, result.
EDGES = ("lake_to_db", "db_to_lake", "lake_shuffle", "db_shuffle", "result")


def row_bytes(df: DataFrame):
    """Bytes of a row's values: fixed widths, or the length of strings and binaries."""
    width = {"int": 4, "bigint": 8, "double": 8, "float": 4, "date": 4, "timestamp": 8, "timestamp_ntz": 8, "boolean": 1, "smallint": 2, "tinyint": 1}
    total = F.lit(0).cast("long")
    for name, kind in df.dtypes:
        total = total + (F.coalesce(F.octet_length(F.col(f"`{name}`")), F.lit(0)) if kind in ("string", "binary") else F.lit(width.get(kind, 16)))
    return total


def _figures(seen: Observation) -> dict[str, int]:
    """What was observed. An edge that the plan dropped, as the other side of the join came out empty, was not crossed: it has no figures even when all listeners have been told."""
    done = lambda: seen._jo is not None and seen._jo.future().isCompleted()
    if not done():
        SparkSession.active()._jsc.sc().listenerBus().waitUntilEmpty(30_000)
    if not done() or seen._jo.getRow().size() == 0:
        return {"tuples": 0, "bytes": 0}
    return seen.get


class Ledger:
    """Counts of tuples and bytes by edge. An edge is observed where it is crossed, outside of subqueries; figures are there after the run's action."""

    def __init__(self) -> None:
        self._seen: list[tuple[str, int, Observation, Callable[[], bool] | None]] = []
        self.fixed: dict[str, int] = {}

    def track(self, df: DataFrame, edge: str, copies: int = 1, when: Callable[[], bool] | None = None) -> DataFrame:
        """Count `df` on an edge. `when`, asked after the action, tells whether the edge was crossed, where only the executed plan knows."""
        if edge not in EDGES:
            raise ValueError(f"no edge {edge}")
        seen = Observation()
        self._seen.append((edge, copies, seen, when))
        return df.observe(seen, F.count(F.lit(1)).alias("tuples"), F.coalesce(F.sum(row_bytes(df)), F.lit(0)).alias("bytes"))

    def note(self, what: str, amount: int) -> None:
        """A figure known beforehand, such as the bytes of a filter."""
        self.fixed[what] = self.fixed.get(what, 0) + amount

    def totals(self) -> dict[str, tuple[int, int]]:
        """Tuples and bytes of each edge. Waits for the run's action."""
        out: dict[str, tuple[int, int]] = {}
        for edge, copies, seen, when in self._seen:
            if when is not None and not when():
                continue
            got = _figures(seen)
            a, b = out.get(edge, (0, 0))
            out[edge] = (a + copies * got["tuples"], b + copies * got["bytes"])
        return out

    def tuples(self, edge: str) -> int:
        return self.totals().get(edge, (0, 0))[0]

    def to_df(self, spark: SparkSession) -> DataFrame:
        return spark.createDataFrame([(e, t, b) for e, (t, b) in sorted(self.totals().items())] or [], "edge string, tuples long, bytes long")


def ship_by_hash(df: DataFrame, keys: list[str], workers: int) -> DataFrame:
    """Each tuple straight to the worker that the shared hash names."""
    return df.repartition(workers, *keys)


def ship_grouped(df: DataFrame, cluster: Cluster) -> DataFrame:
    """Each lake worker's tuples to the database worker that its group reads for: many to one. An exchange, so the lake's scan keeps its own tasks."""
    reader = {worker: i for i, group in enumerate(cluster.groups()) for worker in group}
    worker = F.pmod(F.spark_partition_id(), F.lit(cluster.lake_workers))
    placed = df.withColumn("__reader", F.get(F.array(*[F.lit(reader[w]) for w in range(cluster.lake_workers)]), worker))
    return placed.repartitionById(cluster.db_workers, F.col("__reader")).drop("__reader")


def ship_all(df: DataFrame) -> DataFrame:
    """All tuples to every worker. Callers check the size first."""
    return F.broadcast(df)


def deliver(df: DataFrame, ledger: Ledger | None = None) -> DataFrame:
    """The result to one database worker, by an exchange: the last aggregation keeps its own tasks."""
    return (ledger.track(df, "result") if ledger is not None else df).repartition(1)


def edges_of(ledgers: Iterable[tuple[str, Ledger]], spark: SparkSession) -> DataFrame:
    """Figures of several runs: algorithm, edge, tuples, bytes."""
    rows = [(name, e, t, b) for name, ledger in ledgers for e, (t, b) in sorted(ledger.totals().items())]
    return spark.createDataFrame(rows, "algorithm string, edge string, tuples long, bytes long")
