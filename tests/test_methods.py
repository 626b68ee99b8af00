"""Methods against the direct join, filters, ledger, solver, advisor."""

import math
import random

import pytest
from pyspark.sql import functions as F

from twosite import bloom, workloads
from twosite.bloom import Bloom, BloomSpec, key_of
from twosite.model import DB, LAKE, Cluster, JoinQuery, TwoSiteTable, from_sql
from twosite.plans import advisor, algorithms, baselines, measures
from twosite.plans.planner import localize
from twosite.queries import BASELINES, CLUSTER, methods, spec_for

SF = "/root/testdata/sf0.001"
SF2 = "/root/testdata/sf0.01"


def rows(df):
    return sorted(map(tuple, df.collect()), key=str)


def frames(spark, t_rows, l_rows):
    t = spark.createDataFrame(t_rows, "k long, d int")
    lake = spark.createDataFrame(l_rows, "k long, e int, g string")
    return JoinQuery(TwoSiteTable(t, DB), TwoSiteTable(lake, LAKE), [("k", "k")], {"d": "d"}, {"e": "e", "g": "g"}, None, None, "d - e between 0 and 1", {"g": "g"})


def direct(q):
    return rows(baselines.brute_force(q))


def every(spark, q, spec=None):
    spec = spec or BloomSpec(512)
    out = {n: rows(m(q).result) for n, m in methods(spec).items()}
    for n in ("semijoin", "serial", "native", "native_runtime_filter", "copartitioned", "replicate", "preload"):
        out[n] = rows(BASELINES[n](q).result)
    return out


def test_all_methods_equal_brute_force_on_the_workload(spark):
    q = workloads.paperlike(spark, SF)
    want = direct(q)
    assert want and all(got == want for got in every(spark, q, spec_for(spark, SF)).values())


EDGES = {
    "empty database": ([], [(1, 1, "a")]),
    "empty lake": ([(1, 1)], []),
    "disjoint": ([(i, 1) for i in range(0, 40, 2)], [(i, 1, "a") for i in range(1, 40, 2)]),
    "same keys": ([(i, 1) for i in range(20)], [(i, i % 3, "a") for i in range(20)]),
    "hot key": ([(7, 1), (8, 2)], [(7, i % 3, "ab"[i % 2]) for i in range(300)] + [(8, 1, "c")]),
    "nulls": ([(None, 1), (1, 1), (None, None)], [(None, 1, "a"), (1, 1, None), (1, None, "b")]),
    "duplicates": ([(1, 1)] * 3, [(1, 1, "a")] * 4),
    "negative and large": ([(-5, 1), (2**40, 2), (-(2**62), 0)], [(-5, 1, "a"), (2**40, 1, "b"), (-(2**62), 0, "c"), (5, 1, "d")]),
    "boundary days": ([(1, 5)], [(1, 6, "a"), (1, 5, "b"), (1, 4, "c"), (1, 3, "d")]),
}


@pytest.mark.parametrize("case", EDGES)
def test_edges(spark, case):
    q = frames(spark, *EDGES[case])
    want = direct(q)
    got = {n: rows(m(q).result) for n, m in methods(BloomSpec(64, family="quad31")).items()}
    assert all(g == want for g in got.values()), (want, got)


@pytest.mark.parametrize("cluster", [Cluster(1, 1), Cluster(3, 3), Cluster(1, 4)])
def test_worker_counts_do_not_matter(spark, cluster):
    q = frames(spark, *EDGES["hot key"])
    assert rows(algorithms.zigzag_join(q, cluster).result) == direct(q)


def test_keys_of_other_types(spark):
    t = spark.createDataFrame([("abc", 1, 1.5), ("x", 2, 2.5)], "a string, b int, d double")
    lake = spark.createDataFrame([("abc", 1, "g"), ("abc", 2, "h"), ("x", 2, "g")], "a string, b int, g string")
    q = JoinQuery(TwoSiteTable(t, DB), TwoSiteTable(lake, LAKE), [("a", "a"), ("b", "b")], {"d": "d"}, {"g": "g"}, None, None, None, {"g": "g"}, {"n": "count(*)", "s": "sum(d)"})
    assert rows(algorithms.zigzag_join(q).result) == [("g", 2, 4.0)]


def test_outer_joins_reduce_only_the_side_that_is_not_kept(spark):
    t = spark.createDataFrame([(1, 10), (2, 20), (None, 30)], "k long, d int")
    lake = spark.createDataFrame([(1, "a"), (3, "b"), (None, "c")], "k long, g string")
    base = dict(db=TwoSiteTable(t, DB), lake=TwoSiteTable(lake, LAKE), on=[("k", "k")], db_cols={"d": "d"}, lake_cols={"g": "g"}, group_by={"g": "g"}, aggs={"n": "count(*)", "s": "sum(d)"})
    want = {"keep_db": [("a", 1, 10), (None, 2, 50)], "keep_lake": [("a", 1, 10), ("b", 1, None), ("c", 1, None)], "keep_both": [("a", 1, 10), ("b", 1, None), ("c", 1, None), (None, 2, 50)]}
    for how, expected in want.items():
        q = JoinQuery(**base, how=how)
        for run in (algorithms.zigzag_join(q), algorithms.lake_repartition_join(q, bloom=BloomSpec(64)), algorithms.db_side_join(q, bloom=BloomSpec(64))):
            assert rows(run.result) == sorted(expected, key=str), how


@pytest.mark.parametrize("family", ["xxhash64", "quad31", "md5"])
@pytest.mark.parametrize("engine", ["words", "bit_table", "bitmap", "jvm"])
def test_no_false_negatives(spark, family, engine):
    if engine == "jvm" and family != "xxhash64":
        pytest.skip("the JVM's filter has its own hash")
    keys = spark.range(0, 400).select((F.col("id") * 37 - 500).alias("k"))
    probe = spark.range(-2000, 16000).select(F.col("id").alias("k"))
    passed = Bloom(keys, F.col("k"), BloomSpec(4001, 2, family, engine)).apply(probe, F.col("k"))
    assert keys.exceptAll(passed).count() == 0
    assert passed.count() < 6000


def test_engines_agree_bit_for_bit(spark):
    keys, probe = spark.range(300), spark.range(5000)
    got = [rows(Bloom(keys, F.col("id"), BloomSpec(2400, 2, "quad31", e)).apply(probe, F.col("id"))) for e in ("words", "bit_table", "bitmap")]
    assert got[0] == got[1] == got[2]


def test_merge_is_or_and_partitions_do_not_matter(spark):
    spec = BloomSpec(1000, 3, "quad31")
    whole = rows(bloom.words_table(spark.range(200), F.col("id"), spec))
    for parts in (1, 4, 16):
        assert rows(bloom.words_table(spark.range(200).repartition(parts), F.col("id"), spec)) == whole
    a, b = bloom.words_table(spark.range(120), F.col("id"), spec), bloom.words_table(spark.range(80, 200), F.col("id"), spec)
    assert rows(bloom.merge(a, b)) == rows(bloom.merge(b, a)) == rows(bloom.merge(a, b, b)) == whole


@pytest.mark.parametrize("bits,hashes", [(4, 1), (8, 2), (16, 4)])
def test_error_rate_is_as_expected(spark, bits, hashes):
    n, tries = 4000, 40_000
    passed = Bloom(spark.range(n), F.col("id"), BloomSpec(bits * n, hashes, "xxhash64")).apply(spark.range(n, n + tries), F.col("id")).count()
    p = bloom.expected_fpr(n, bits * n, hashes)
    assert abs(passed - p * tries) < 5 * math.sqrt(p * (1 - p) * tries) + 0.05 * p * tries
    assert abs(bloom.expected_fpr(16e6, 128e6, 2) - 0.0489) < 1e-4


def test_sizing_and_overlap():
    bits, hashes = bloom.size_for(1000, 0.01)
    assert bloom.expected_fpr(1000, bits, hashes) < 0.0105
    rng, m, k = random.Random(1), 20_000, 2
    fill = lambda keys: {hash((x, i)) % m for x in keys for i in range(k)}
    a, b = fill(range(1000)), fill(range(600, 1600))
    assert abs(bloom.overlap_from_fill(len(a), len(b), len(a & b), m, k) - 400) < 60
    assert rng is not None


@pytest.mark.parametrize("sf,golden", [(SF, (155, 2406, 224, 28, 4)), (SF2, (1515, 23882, 2713, 312, 55))])
def test_goldens_and_traffic(spark, sf, golden):
    spec, runs = spec_for(spark, sf), {}
    q = workloads.paperlike(spark, sf)
    for n in ("repartition", "repartition_bloom", "zigzag", "db", "db_bloom", "broadcast"):
        run = runs[n] = methods(spec)[n](workloads.paperlike(spark, sf))
        assert sum(r["n"] for r in run.collect()) == golden[4]
    edge = lambda n, e: runs[n].ledger.tuples(e)
    t, lake, lake2, t2, _ = golden
    assert (edge("repartition", "lake_shuffle"), edge("repartition", "db_to_lake")) == (lake, t)
    assert (edge("repartition_bloom", "lake_shuffle"), edge("repartition_bloom", "db_to_lake")) == (lake2, t)
    assert (edge("zigzag", "lake_shuffle"), edge("zigzag", "db_to_lake")) == (lake2, t2)
    assert (edge("db", "lake_to_db"), edge("db_bloom", "lake_to_db")) == (lake, lake2)
    assert edge("broadcast", "db_to_lake") == CLUSTER.lake_workers * t
    assert measures.reduction_report(runs)["zigzag"] == (lake / lake2, t / t2)
    a, b = localize(q, q.db), localize(q, q.lake)
    reduced = Bloom(a.select(*q.keys), key_of(q.keys), spec).apply(b, key_of(q.keys))
    assert b.join(a, q.keys, "left_semi").exceptAll(reduced).count() == 0


def test_second_shuffle_in_the_database_is_counted(spark):
    run = algorithms.db_side_join(workloads.paperlike(spark, SF), CLUSTER, final="repartition")
    run.collect()
    assert run.ledger.tuples("db_shuffle") == 155 + 2406


def test_plans(spark):
    q = workloads.paperlike(spark, SF)
    spark.conf.set("spark.sql.adaptive.enabled", "false")
    try:
        for run in (algorithms.lake_repartition_join(q, CLUSTER), algorithms.lake_repartition_join(q, CLUSTER, BloomSpec(64)), algorithms.zigzag_join(q, CLUSTER)):
            plan = run.result._jdf.queryExecution().executedPlan().toString()
            outer = plan.split("Subquery")[0]
            assert outer.count("hashpartitioning(key_0") + outer.count("hashpartitioning(key_0_lake") <= 2, outer
        assert "PushedFilters: [IsNotNull" in algorithms.db_side_join(q, CLUSTER).explain() and "ReadSchema" in run.explain()
        zig = algorithms.zigzag_join(q, CLUSTER)
        assert "InMemoryTableScan" in zig.explain() and zig.stages
    finally:
        spark.conf.unset("spark.sql.adaptive.enabled")


def test_solver():
    d = workloads.Domain(1500, 15000, 20000)
    assert workloads.solve(workloads.TABLE1, d) == (536, 4198, 1071, 11204)
    assert workloads.solve(workloads.Setting(0.1, 0.4, 0.2, 0.4), d) is None
    assert len(workloads.FIG9) == 4 and all(workloads.solve(s, d) for s in workloads.FIG9)


def test_advisor_rules_and_costs():
    make = lambda sd, sl, x, d=1000, k=1000: advisor.Stats(int(sd * 1e6), int(sl * 1e7), sd, sl, int(sd * 2e7), int(sl * 4e8), d, k, x)
    pick = lambda s, **m: advisor.advise(s, CLUSTER, **m).algorithm
    assert pick(make(0.1, 0.0005, 100)) == "db"
    assert pick(make(0.1, 0.01, 100)) == "db_bloom"
    assert pick(make(0.0005, 0.2, 100)) == "broadcast"
    assert pick(make(0.1, 0.4, 950)) == "repartition"
    assert pick(make(0.1, 0.4, 950, d=1000, k=9000)) == "repartition_bloom"
    assert pick(make(0.1, 0.4, 100)) == "zigzag"
    assert pick(make(0.1, 0.4, 100), mode="cost") in ("zigzag", "zigzag_db_final")
    tiny = make(1e-5, 0.4, 5, d=10, k=1000)
    costs = advisor.advise(tiny, CLUSTER, mode="cost").costs
    assert costs["broadcast"] < costs["repartition"]


def test_broadcast_checks_its_size(spark):
    with pytest.raises(ValueError):
        algorithms.lake_broadcast_join(workloads.paperlike(spark, SF), CLUSTER, most_bytes=100)
    with pytest.raises(ValueError):
        BloomSpec(1 << 40)


def test_statement(spark):
    workloads.read(spark, SF, "orders").createOrReplaceTempView("o")
    workloads.read(spark, SF, "lineitem").createOrReplaceTempView("i")
    q = from_sql(spark, "select l.l_linestatus, count(*) as n from o t join i l on t.o_orderkey = l.l_orderkey where t.o_orderpriority = '1-URGENT' and l.l_returnflag = 'R' and (datediff(l.l_shipdate, t.o_orderdate) between 0 and 90) group by l.l_linestatus")
    assert rows(algorithms.zigzag_join(q).result) == [("F", 10), ("O", 3)]
    with pytest.raises(ValueError):
        from_sql(spark, "select 1")


def test_flagship(spark):
    import __spark_entry__

    got = __spark_entry__.entry(spark).collect()
    assert len(got) == 19 and sum(r["n"] for r in got) == 23


def test_measures(spark):
    q = workloads.paperlike(spark, SF)
    got = measures.timed(lambda: algorithms.db_side_join(q, CLUSTER), reps=2)
    assert got["mean"] > 0 and measures.speedup(got, got) == 1 and measures.filter_gain(got, got) == 0
    assert measures.scan_cost(workloads.read(spark, SF, "lineitem"), ["l_orderkey"])["read_schema"].startswith("ReadSchema: struct<l_orderkey:bigint>")


def test_remote_read_covers_the_whole_table(spark):
    from twosite.relational import QUERIES

    sf = "/root/testdata/sf0.1"
    got = {r.part: r.n for r in QUERIES["udtf_remote_read"](spark, sf).collect()}
    flagged = workloads.read(spark, sf, "lineitem").where("l_returnflag = 'R'")
    assert got == {r.part: r.n for r in flagged.groupBy(F.expr("l_orderkey div 5000").alias("part")).agg(F.count("*").alias("n")).collect()}
    assert sum(got.values()) == flagged.count() and len(got) > 4


def test_remote_read_equals_its_sql_below_zero(spark, tmp_path):
    import duckdb
    from twosite.relational import ORACLES, QUERIES

    keys = [None, -20001, -10000, -9999, -5001, -5000, -4999, -1, 0, 1, 4999, 5000, 9999, 10000, 19999]
    for name, some in (("both", keys), ("below", [k for k in keys if k is not None and k < 0]), ("null", [None]), ("none", [])):
        spark.createDataFrame([(k, f) for k in some for f in ("R", "A")], "l_orderkey long, l_returnflag string").write.parquet(f"{tmp_path}/{name}/lineitem.parquet")
        got = [(r.part, r.n) for r in QUERIES["udtf_remote_read"](spark, f"{tmp_path}/{name}").collect()]
        con = duckdb.connect()
        con.sql(f"create view lineitem as select * from '{tmp_path}/{name}/lineitem.parquet/*.parquet'")
        assert sorted(got) == sorted(con.sql(ORACLES["udtf_remote_read"]).fetchall())


def test_figures_cover_their_grids():
    from twosite.queries import FIGURES, QUERIES, feasible

    for n in (8, 10, 11, 12, 13):
        shown = [s for name in (f"fig{n}_traffic", f"fig{n}_traffic_rest") if name in QUERIES for s in feasible(FIGURES[name])]
        assert sorted(s.name for s in shown) == sorted(s.name for s in feasible(getattr(workloads, f"FIG{n}")))
