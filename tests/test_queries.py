"""Registered queries against DuckDB, dual-mode operators against brute force."""

import pytest
from pyspark.sql import functions as F

from segstore import registry
from segstore.functions.bounds import ErrorBound
from segstore.operators import query as dual
from segstore.operators.codec import compress, decompress
from segstore.plans.predicate import Cmp
from segstore.plans.query import DualEngine, Query, parse
from segstore.sources.series import SeriesSpec

SOME = ["op_join_merge", "op_rollup", "op_time_session", "op_udtf", "series_user_cum", "gap_interpolation_ship_grid", "cone_part_price", "cone_case_b", "bound_audit_event_ma", "sum_ebs_tight", "sum_ebs_printed", "avg_bounds_greedy", "filter_logic", "weave_two", "q6_agg_range", "dual_q9_latest", "dual_q10_time_bucket", "backend_equal", "stream_tumbling"]


@pytest.mark.parametrize("name", SOME)
def test_against_sql(name, check):
    check(name, registry.QUERIES[name], registry.ORACLE[name])


@pytest.fixture(scope="module")
def store(spark):
    import math

    rows = [(i, 50 + 10 * math.sin(i / 40) + (25 if i % 53 == 7 else 0), 100 + i / 7 + (30 if i % 71 == 3 else 0)) for i in range(900)]
    df = spark.createDataFrame(rows, "pos long, x double, y double")
    return df, compress(df, SeriesSpec("t", (), ("x", "y"), "abs", 0.5), chunk_len=256)


PREDICATES = [Cmp("x", ">", 52.0), Cmp("x", "<=", 47.5) & Cmp("y", ">", 130.0), ~(Cmp("x", ">=", 55.0) | Cmp("y", "<", 120.0)), Cmp("x", "=", 50.0), Cmp("x", ">", 45.0) & Cmp("x", "<", 50.0)]


@pytest.mark.parametrize("pred", PREDICATES)
def test_dual_equals_points(store, pred):
    df, st = store
    wide = decompress(st).groupBy("pos").pivot("col", ["x", "y"]).agg(F.first("v"))
    want = wide.where(F.col("pos").between(100, 800) & pred.value(F.col))
    f = dual.filtered(st, dual.weave(st, ["x", "y"], (100, 800)), ["x", "y"], pred)
    got = dual.output(f, (), ["x", "y"])
    assert sorted(r["pos"] for r in got.collect()) == sorted(r["pos"] for r in want.collect())
    truth = want.agg(F.sum("y"), F.count("y"), F.min("y"), F.max("y")).first()
    for fn, t in zip(("sum", "count", "min", "max"), truth):
        rows = dual.aggregate(st, f, fn, "y", []).collect()
        assert (rows[0][0] == pytest.approx(t, rel=1e-9)) if t else rows == []


@pytest.mark.parametrize("pred", PREDICATES[:3])
@pytest.mark.parametrize("fn", ["sum", "count", "avg"])
def test_bounds_hold(store, pred, fn):
    df, st = store
    f = dual.filtered(st, dual.weave(st, ["x", "y"]), ["x", "y"], pred, "EBS", "y")
    got = dual.aggregate(st, f, fn, "y", [], "EBS").first()
    t = df.where(pred.value(F.col)).agg({"sum": F.sum, "count": F.count, "avg": F.avg}[fn]("y")).first()[0]
    assert got["lb"] - 1e-6 <= t <= got["ub"] + 1e-6 and got["lb"] - 1e-6 <= got["e"] <= got["ub"] + 1e-6


def test_avg_bounds_against_all_subsets(spark):
    from itertools import combinations

    st = compress(spark.createDataFrame([(i, float(v)) for i, v in enumerate([10, 12, 14, 30, 18, 20])], "pos long, v double"), SeriesSpec("t", (), ("v",), "abs", 1.0), min_seg_len=3, slope="f64")
    f = dual.filtered(st, dual.weave(st, ["v"]), ["v"], Cmp("v", ">", 13.5), "EB", "v")
    got = dual.aggregate(st, f, "avg", "v", [], "EB").first()
    sure, open_ = [31.0, 19.0, 21.0], [15.0]  # upper ends
    best = max((sum(sure) + sum(c)) / (3 + len(c)) for k in range(2) for c in combinations(open_, k))
    assert got["ub"] == pytest.approx(best)


def test_plan_has_one_weave_exchange_and_no_python(store):
    _, st = store
    plan = dual.weave(st, ["x", "y"])._jdf.queryExecution().executedPlan().toString()
    assert plan.count("Exchange hashpartitioning") == 1 and "Python" not in plan and "Arrow" not in plan


def test_parse():
    q = parse("select avg(m256) from data where time between 10 and 20 and m64 > 48.0 and (m1024 < 50 or not m64 <= 3) and tag='a' group by tag, bucket(5)", ("tag",))
    assert q.between == (10, 20) and q.tags == "tag='a'" and q.by == ("tag",) and q.bucket == 5 and q.aggs == (("avg", "m256"),)
    assert parse("select v from data limit 5", ()).limit == 5
    with pytest.raises(ValueError):
        parse("delete from data", ())


def test_limit_refills(store):
    _, st = store
    q = Query(("x",), where=Cmp("x", ">", 59.0), limit=12)
    assert DualEngine(st).run(q).count() == 12


def test_edges(spark):
    spec = SeriesSpec("t", ("tag",), ("v",), "rel", 0.01)
    empty = spark.createDataFrame([], "tag string, pos long, v double")
    assert compress(empty, spec).segments.count() == 0
    odd = spark.createDataFrame([("a", 0, None), ("a", 1, float("nan")), ("a", 2, 0.0), ("a", 3, -5.0), ("b", 0, 1e12), (None, 0, 4.0)], "tag string, pos long, v double")
    got = {(r["tag"], r["pos"]): r["v"] for r in decompress(compress(odd, spec)).collect()}
    assert len(got) == 6 and got["a", 2] == 0.0 and got["a", 0] is None and abs(got["a", 3] + 5) <= 0.0501 and got[None, 0] is not None
    assert ErrorBound.abs(1).kind == "abs"


@pytest.mark.parametrize("name", ["high_reading", "avg_daily_active"])
def test_dual_answers_with_lost_or_wrong_rows_do_not_pass(name, spark, sf, monkeypatch):
    run, dual = registry.QUERIES[f"dual_{name}"], registry.workloads.dual_bench
    assert run(spark, sf).first()["ok"]
    value = "v" if name == "high_reading" else "count_v"
    for spoil in (lambda got: got.limit(0), lambda got: got.withColumn(value, got[value] * 1.5 + 1)):
        monkeypatch.setattr(registry.workloads, "dual_bench", lambda s, d, n, spoil=spoil: spoil(dual(s, d, n)))
        assert not run(spark, sf).first()["ok"]


def test_engines_agree_on_stored_tables(spark, sf, tmp_path):
    from segstore import experiments
    from segstore.plans import workloads

    st, raw, measures = experiments.on_disk(spark, sf, "event_ma", str(tmp_path))
    q = Query(("m256",), between=(100, 499), where=Cmp("m64", ">", 50.0))
    made = {r["pos"]: r["m256"] for r in DualEngine(st).run(q).collect()}
    want = {r["pos"]: r["m256"] for r in workloads.dual(spark, sf, "event_ma", q).collect()}
    assert made == want and made
    assert raw.count() * 3 == measures["values"] and measures["disk_bytes"] > 0
    assert all(t > 0 for t in experiments.timed(lambda: raw.where("pos < 5")))


@pytest.mark.parametrize("name", ["op_math", "bf16_directed", "quantize_rel"])
def test_values_of_zero_against_sql(name, spark, tmp_path):
    from conftest import same

    rows = [(0, 0.0), (1, 0.01), (2, 50.0), (3, 560.21)]
    spark.createDataFrame(rows, "event_id long, value double").coalesce(1).write.parquet(str(tmp_path / "made"))
    (tmp_path / "in").mkdir()
    next((tmp_path / "made").glob("part-*")).rename(tmp_path / "in" / "events.parquet")
    same(spark, name, str(tmp_path / "in"), registry.QUERIES[name], registry.ORACLE[name])


def test_compressed_stream_decodes_its_events_only(spark, tmp_path, monkeypatch):
    """Events of one user far apart, of several chunks, of 0 and of no user: no position between them is decoded."""
    from segstore.streaming import stream

    rows = [(i * 9_000, 1, 5.0 + i % 3) for i in range(20)] + [(70_000, 2, 0.0), (7, None, 3.0)]
    spark.createDataFrame(rows, "event_id long, user_id long, value double").coalesce(1).write.parquet(str(tmp_path / "made"))
    (tmp_path / "in").mkdir()
    next((tmp_path / "made").glob("part-*")).rename(tmp_path / "in" / "events.parquet")
    seen = []
    monkeypatch.setattr(stream, "decompress", lambda st: seen.append(decompress(st)) or seen[-1])
    assert stream.compressed(spark, str(tmp_path / "in")).first() == (22, 0)
    assert seen[0].count() == 22


MOVED = ["cone_case_a", "cone_case_b", "cone_planted_spikes", "detect_vopt_small", "filter_logic", "hot_series_chunks", "count_unknown_part", "avg_bounds_greedy", "avg_monte_carlo", "min_max_default"]


@pytest.mark.parametrize("name", MOVED)
def test_moved_queries_read_a_given_table(name, check, spark, tmp_path):
    check(name, registry.QUERIES[name], registry.ORACLE[name])
    with pytest.raises(Exception, match="PATH_NOT_FOUND"):
        registry.QUERIES[name](spark, str(tmp_path)).collect()


def test_averages_broadcast_no_tables_of_groups(spark, sf):
    """Joins of a row for each group are not left to the driver's memory where the limit is Spark's own 10 MB; lower limits stay."""
    limit = "spark.sql.autoBroadcastJoinThreshold"
    before = spark.conf.get(limit)
    query = Query(aggs=(("avg", "v"),), by=("user_id",), where=Cmp("v", ">", 50.0), style="EBS")
    try:
        spark.conf.unset(limit)
        registry.workloads.dual(spark, sf, "user_value", query)
        assert spark.conf.get(limit) == str(256 << 10)
        spark.conf.set(limit, "-1")
        registry.workloads.dual(spark, sf, "user_value", query)
        assert spark.conf.get(limit) == "-1"
    finally:
        spark.conf.set(limit, before)
