"""Tables of the two sites, the query that joins them, the workers of each site, and a run's outcome."""

from __future__ import annotations

import re
from collections.abc import Sequence
from dataclasses import dataclass, field, replace

from pyspark.sql import Column, DataFrame, SparkSession
from pyspark.sql import functions as F

DB, LAKE = "db", "lake"

#: Joins by the side whose unmatched rows are kept, with Spark's name where the database side stands left.
JOINS = {"inner": "inner", "keep_db": "left", "keep_lake": "right", "keep_both": "full"}

#: Aggregates that can be computed in part where the join runs and completed at delivery.
DECOMPOSABLE = ("count", "sum", "min", "max", "avg", "bit_or", "bit_and")


@dataclass(frozen=True)
class Cluster:
    """Workers of each site. Fewer database than lake workers; the coordinator is the driver."""

    db_workers: int = 4
    lake_workers: int = 8

    def __post_init__(self):
        if not 1 <= self.db_workers <= self.lake_workers:
            raise ValueError("needs 1 <= db_workers <= lake_workers")

    def groups(self) -> list[list[int]]:
        """Lake workers dealt evenly to the database workers that read from them."""
        return [list(range(i, self.lake_workers, self.db_workers)) for i in range(self.db_workers)]

    @classmethod
    def for_bytes(cls, lake_bytes: int, target: int = 256 << 20, ratio: int = 6) -> Cluster:
        """Partition counts from the bytes that a lake shuffle carries, about `target` each."""
        n = max(1, -(-lake_bytes // target))
        return cls(max(1, n // ratio), n)


@dataclass(frozen=True)
class TwoSiteTable:
    """A frame and the site that it lives on."""

    df: DataFrame
    site: str
    unique_key: str | None = None

    def __post_init__(self):
        if self.site not in (DB, LAKE):
            raise ValueError(f"site is {DB!r} or {LAKE!r}")


@dataclass(frozen=True)
class JoinQuery:
    """Local predicates, equi-join, a predicate across the joined pair, grouping and aggregation.

    `db_cols` and `lake_cols` name what each side must carry beyond its key; names are unique over both sides.
    `on` has pairs of key expressions. Null keys match nothing.
    """

    db: TwoSiteTable
    lake: TwoSiteTable
    on: Sequence[tuple[str, str]]
    db_cols: dict[str, str] = field(default_factory=dict)
    lake_cols: dict[str, str] = field(default_factory=dict)
    db_pred: Column | str | None = None
    lake_pred: Column | str | None = None
    post_pred: Column | str | None = None
    group_by: dict[str, str] = field(default_factory=dict)
    aggs: dict[str, str] = field(default_factory=lambda: {"n": "count(*)"})
    how: str = "inner"

    def __post_init__(self):
        if self.db.site != DB or self.lake.site != LAKE:
            raise ValueError("the first table lives in the database, the second in the lake")
        if not self.on:
            raise ValueError("an equi-join needs a key")
        if self.how not in JOINS:
            raise ValueError(f"how is one of {', '.join(JOINS)}")
        if clash := set(self.db_cols) & set(self.lake_cols):
            raise ValueError(f"both sides carry {sorted(clash)}")

    @property
    def keys(self) -> list[str]:
        return [f"key_{i}" for i in range(len(self.on))]

    @property
    def may_reduce_lake(self) -> bool:
        """Whether lake rows without a partner may be dropped early."""
        return self.how in ("inner", "keep_db")

    @property
    def may_reduce_db(self) -> bool:
        return self.how in ("inner", "keep_lake")

    @property
    def decomposable(self) -> bool:
        return all(re.match(rf"\s*({'|'.join(DECOMPOSABLE)})\s*\((?!\s*distinct)", a, re.I) for a in self.aggs.values())

    def swap_tables(self, db: DataFrame | None = None, lake: DataFrame | None = None) -> JoinQuery:
        return replace(self, db=replace(self.db, df=db if db is not None else self.db.df), lake=replace(self.lake, df=lake if lake is not None else self.lake.df))


def as_column(predicate: Column | str) -> Column:
    return F.expr(predicate) if isinstance(predicate, str) else predicate


def from_sql(spark: SparkSession, text: str, db_alias: str = "t", lake_alias: str = "l") -> JoinQuery:
    """Read one statement `select g, aggs from a t join b l on t.k = l.k where ... group by g` over two registered views.

    Conjuncts that name one alias go to its site, the others stay after the join. Columns of both sides need names of their own.
    """
    m = re.fullmatch(rf"\s*select\s+(.*?)\s+from\s+(\w+)\s+(?:as\s+)?{db_alias}\s+join\s+(\w+)\s+(?:as\s+)?{lake_alias}\s+on\s+(.*?)(?:\s+where\s+(.*?))?\s+group\s+by\s+(.*?)\s*;?\s*", text, re.S | re.I)
    if not m:
        raise ValueError("not a statement of the supported form")
    out, db_view, lake_view, on, where, groups = m.groups()

    def parts(source: str, word: str) -> list[str]:
        found, depth, at = [], 0, 0
        for x in re.finditer(rf"[()]|{word}", source, re.I):
            depth += {"(": 1, ")": -1}.get(x[0], 0)
            if x[0] not in "()" and depth == 0:
                found.append(source[at : x.start()])
                at = x.end()
        return [f.strip() for f in [*found, source[at:]] if f.strip()]

    sides = {db_alias: re.compile(rf"\b{db_alias}\.(\w+)", re.I), lake_alias: re.compile(rf"\b{lake_alias}\.(\w+)", re.I)}
    local: dict[str, list[str]] = {db_alias: [], lake_alias: []}
    keys, post = [], []
    for c in [*parts(on, r"\band\b"), *(parts(where, r"\band\b") if where else [])]:
        named = [a for a in sides if sides[a].search(c)]
        pair = re.fullmatch(r"(\w+)\.(\w+)\s*=\s*(\w+)\.(\w+)", c)
        if pair and len(named) == 2:
            by = {pair[1].lower(): pair[2], pair[3].lower(): pair[4]}
            keys.append((by[db_alias], by[lake_alias]))
        elif len(named) == 1:
            local[named[0]].append(sides[named[0]].sub(r"\1", c))
        else:
            post.append(c)
    strip = lambda s: re.sub(rf"\b(?:{db_alias}|{lake_alias})\.", "", s)
    names = parts(groups, ",")
    shown = dict(re.fullmatch(r"(.*?)(?:\s+as\s+(\w+))?", p, re.S | re.I).groups() for p in parts(out, ","))
    aggs = {name or "value": strip(e) for e, name in shown.items() if e not in names}
    group_by = {(shown.get(g) or re.sub(r".*\.", "", g)): strip(g) for g in names}
    used = " ".join([*post, *groups.split(","), *shown])
    cols = {a: {x: x for x in dict.fromkeys(sides[a].findall(used))} for a in sides}
    both = lambda c: " and ".join(f"({x})" for x in c) or None
    return JoinQuery(
        TwoSiteTable(spark.table(db_view), DB), TwoSiteTable(spark.table(lake_view), LAKE), keys, cols[db_alias], cols[lake_alias],
        both(local[db_alias]), both(local[lake_alias]), both(map(strip, post)), group_by, aggs,
    )
