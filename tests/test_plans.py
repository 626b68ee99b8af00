"""Plans, ledgers and sizes of the methods: what is scanned, shuffled, counted and refused."""

import pytest
from pyspark.sql import functions as F

from twosite import bloom, workloads
from twosite.bloom import Bloom, BloomSpec
from twosite.model import Cluster
from twosite.plans import advisor, algorithms, measures
from twosite.plans.planner import settings
from twosite.queries import CLUSTER, QUERIES, methods, spec_for
from twosite.transfer import deliver, ship_grouped

SF = "/root/testdata/sf0.001"
SF2 = "/root/testdata/sf0.01"


def test_a_filter_of_several_pieces_equals_its_words(spark, monkeypatch):
    monkeypatch.setattr(bloom, "PIECE_WORDS", 4)
    spec = BloomSpec(1000, 2, "quad31")
    keys = spark.range(60)
    words = {r.word: r.bits for r in bloom.words_table(keys, F.col("id"), spec).collect()}
    want = [words.get(i, 0) for i in range(16)]
    for fan_in in (0, 1, 3):
        assert bloom.dense_filter(keys.repartition(7), F.col("id"), BloomSpec(1000, 2, "quad31", fan_in=fan_in)).first()["filter"] == want
    assert bloom.finalize(bloom.words_table(keys, F.col("id"), spec), spec).first()["filter"] == want
    probe = spark.range(1000)
    assert probe.join(keys, "id", "left_semi").exceptAll(Bloom(keys, F.col("id"), spec).apply(probe, F.col("id"))).count() == 0


def test_filters_are_bounded_and_sized_by_keys(spark):
    assert BloomSpec.for_keys(10**12).bytes == bloom.MOST_BYTES
    q = workloads.paperlike(spark, SF2)
    keys = measures.join_key_selectivity(algorithms.localize(q, q.db), algorithms.localize(q, q.lake), q.keys).first()["keys_db"]
    assert 0.8 < algorithms.default_spec(q, algorithms.localize(q, q.db)).bits / (8 * keys) < 1.25


def test_the_scan_keeps_its_tasks(spark):
    lake = spark.range(0, 1000, 1, 12)
    cluster = Cluster(3, 6)
    dealt = ship_grouped(lake.withColumn("from", F.spark_partition_id()), cluster)
    rows = dealt.select("from", F.spark_partition_id().alias("to")).distinct().collect()
    reader = {w: i for i, group in enumerate(cluster.groups()) for w in group}
    assert {r["from"] for r in rows} == set(range(12)) and all(r["to"] == reader[r["from"] % 6] for r in rows)
    assert "Exchange SinglePartition" in deliver(lake)._jdf.queryExecution().executedPlan().toString()
    plan = algorithms.db_side_join(workloads.paperlike(spark, SF), CLUSTER).result._jdf.queryExecution().executedPlan().toString()
    assert "Coalesce" not in plan


def test_second_shuffle_counts_only_where_the_plan_has_it(spark):
    def shuffled():
        run = algorithms.db_side_join(workloads.paperlike(spark, SF), CLUSTER)
        run.collect()
        return run.ledger.tuples("db_shuffle")

    assert shuffled() == 0  # so few rows are broadcast
    with settings(spark, spark__sql__autoBroadcastJoinThreshold="-1", spark__sql__adaptive__autoBroadcastJoinThreshold="-1"):
        assert shuffled() == 155 + 2406


def test_filter_bytes_are_noted_for_filters_in_use(spark):
    q, spec = workloads.paperlike(spark, SF), BloomSpec(800)
    one_way = algorithms.lake_repartition_join(q, CLUSTER, spec).ledger.fixed
    both = algorithms.zigzag_join(q, CLUSTER, spec, spec)
    half = algorithms.zigzag_join(q, CLUSTER, spec, spec, to_lake=False)
    assert one_way == {"filter_build_bytes": 400, "filter_sent_bytes": 800, "filter_bytes": 1200}
    assert both.ledger.fixed["filter_bytes"] == 2400 and half.ledger.fixed == {"filter_build_bytes": 800, "filter_sent_bytes": 400, "filter_bytes": 1200}
    for run in (both, half):
        run.release()


def test_broadcast_sides_are_measured(spark):
    q = workloads.paperlike(spark, SF)
    for final in ("broadcast_db", "broadcast_lake"):
        with pytest.raises(ValueError):
            algorithms.db_side_join(q, CLUSTER, final=final, most_bytes=50)
    hinted = algorithms.db_side_join(q, CLUSTER, size_hint=10, most_bytes=50)  # the hint is wrong: the measured bytes decide
    assert "join in the database (auto)" in hinted.stages


def test_a_join_too_large_to_broadcast_is_shuffled(spark, monkeypatch):
    q = workloads.paperlike(spark, SF)
    want = sorted(map(tuple, algorithms.db_side_join(q, CLUSTER, final="repartition").collect()))
    for final in ("broadcast_db", "broadcast_lake"):
        run = algorithms.db_side_join(q, CLUSTER, final=final, most_bytes=50, over="auto")
        assert "join in the database (auto)" in run.stages and sorted(map(tuple, run.collect())) == want
    monkeypatch.setattr(algorithms, "small_enough", lambda df, most_bytes: False)
    for name in ("db_final_broadcast_db", "db_final_broadcast_lake"):
        assert sorted(map(tuple, QUERIES[name](spark, SF).collect())) == want
    with pytest.raises(ValueError):
        algorithms.db_side_join(q, CLUSTER, over="drop")


def test_lake_is_scanned_once_but_where_stated(spark):
    db, lake = workloads.stored(spark, SF)
    part = lake.inputFiles()[0].rsplit("/", 2)[1]
    spec = spec_for(spark, SF)
    scans = {}
    for name, make in methods(spec).items():
        run = make(workloads.paperlike(spark, SF, db=db, lake=lake))
        run.result.collect()
        scans[name] = measures.scans_of(run, part)
        run.release()
    assert scans == {**dict.fromkeys(scans, 1), "zigzag_db_final": 2}


def test_copies_leave_shares_as_they_are(spark):
    db, lake = workloads.stored(spark, SF, copies=3)
    one, three = (advisor.gather(workloads.paperlike(spark, SF, db=d, lake=x)) for d, x in (workloads.stored(spark, SF), (db, lake)))
    assert three.rows_db == 3 * one.rows_db and three.keys_both == 3 * one.keys_both and three.s_lake == one.s_lake


def test_sample_of_keys_estimates_shares_and_sizes(spark):
    db, lake = workloads.stored(spark, SF2, copies=64)  # some 700 keys join, 200 of them in the sample
    q = workloads.paperlike(spark, SF2, db=db, lake=lake)
    full, part = advisor.gather(q), advisor.gather(q, 0.3)
    for name in ("rows_db", "rows_lake", "bytes_db", "bytes_lake", "keys_db", "keys_lake", "keys_both", "sigma_db", "sigma_lake", "s_db", "s_lake"):
        assert abs(getattr(part, name) / getattr(full, name) - 1) < 0.25, name


def test_measures_of_time():
    slow, fast = {"mean": 4.0, "median": 4.0}, {"mean": 2.0, "median": 2.0}
    assert measures.speedup(slow, fast) == 2 and measures.filter_gain(slow, fast) == 2 and measures.filter_gain(fast, slow) == -2


def test_scan_report_and_bytes(spark):
    df = spark.range(0, 100, 1, 4)
    assert sorted(map(tuple, measures.scan_report(df).collect())) == [(i, 25) for i in range(4)]
    assert measures.frame_bytes(df) == 800


def test_rounds_of_the_methods(spark):
    q, spec = workloads.paperlike(spark, SF), BloomSpec(800)
    rounds = {n: len(run.stages) for n, make in methods(spec).items() for run in [make(q)]}
    assert rounds == {"db": 3, "db_bloom": 5, "broadcast": 3, "repartition": 3, "repartition_bloom": 5, "zigzag": 8, "zigzag_db_final": 6}
    run = algorithms.zigzag_join(q, CLUSTER, spec, spec)
    order = [run.stages.index(x) for x in ("filter on database keys", "lake scan and shuffle, kept on disk", "filter on the lake's keys", "reduced database rows by the shared hash", "join")]
    assert order == sorted(order)
    run.release()
