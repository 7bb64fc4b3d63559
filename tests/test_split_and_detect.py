import pytest
from hypothesis import given, settings
from hypothesis import strategies as st
from pyspark.sql import functions as F

from shapeclean.functions import domains as D
from shapeclean.operators import detect, split
from shapeclean.operators import structure as S
from shapeclean.plans.baselines import brute_force_splits
from shapeclean.plans.pipeline import Pipeline
from shapeclean.plans.view import SortedView
from shapeclean.queries.splits import SPEED


@settings(max_examples=40, deadline=None)
@given(st.text(alphabet="12/:", min_size=1, max_size=8))
def test_orders_equal_brute_force(value):
    for name in ("time", "date"):
        want = sorted(brute_force_splits(value, SPEED[name].pieces))
        for run in split.ORDERS.values():
            assert sorted(run(value, SPEED[name], limit=1000)) == want
            assert sorted(run(value, SPEED[name], limit=1000, naive=True)) == want


def test_taught_splits():
    lib = D.DomainLibrary.default()
    spec = split.infer_split([["Taylor, Jane ", ", $52,072"], ["Blair, John ", ", $73,238"], ["Tony Smith ", ", $1,00,533"]], lib)
    assert split.split_most_specific_first("Doe, Al , $9,100", spec) == [["Doe, Al ", ", $9,100"]]
    spec = split.infer_split([["MAA", " to ", "SIN"], ["LAX", " - ", "ORD"], ["SEA", " / ", "OAK"]], lib)
    assert split.split_left_right("JFK to SFO", spec) == [["JFK", " to ", "SFO"]]
    with pytest.raises(ValueError):
        split.infer_split([["a"], ["a", "b"]], lib)


def test_most_specific_first_needs_fewest_tests():
    line = '12.8.15.14 - - [01/May/2000:10:00:00] "GET /a/p1.html HTTP/1.0" 404 306'
    costs = {}
    for name, run in split.ORDERS.items():
        counter = split.Counter(budget=10**7)
        run(line, SPEED["log4"], counter, limit=10)
        costs[name] = counter.tests
    assert costs["most_specific"] < costs["left_right"] < costs["least_specific"] / 20


def test_statuses(spark):
    rows = [("8:45",), ("8:4:5",), ("x",), (None,), ("1" * 5000 + ":1",)]
    df = spark.createDataFrame(rows, "v string")
    parts, state = split.split_native(F.col("v"), SPEED["time"])
    assert [r[0] for r in df.select(state).collect()] == ["unique", "none", "none", "missing", "unique"]
    several_free = split.SplitSpec((S.Structure.of(D.ANY), S.Structure((S.Slot(D.PUNCTUATION, const=":"),)), S.Structure.of(D.ANY), S.Structure((S.Slot(D.PUNCTUATION, const=";"),)), S.Structure.of(D.ANY)))
    assert [r[0] for r in spark.createDataFrame([("a:b;c",), ("1" * 5000 + ":1;2",)], "v string").select(split.split_native(F.col("v"), several_free)[1]).collect()] == ["unique", "too long"]
    assert df.select(split.split_searched(F.col("v"), SPEED["time"], budget=3)["status"]).where("v is not null").first()[0] in ("budget", "unique")


def test_duplicate_methods_agree(spark):
    df = spark.range(2000).selectExpr("cast(pow(id % 97, 2) as int) % 50 as a", "id % 3 as b")
    found = [sorted(map(tuple, detect.duplicate_anomalies(df, ["a", "b"], m).collect())) for m in ("exact", "hash64", "bloom")]
    assert found[0] == found[1] == found[2]


def test_sigma_and_moments(spark):
    df = spark.createDataFrame([(float(k % 10),) for k in range(100)] + [(1000.0,)], "x double")
    assert [r["x"] for r in detect.sigma_anomalies(df, F.col("x")).collect()] == [1000.0]
    m, s = detect.from_moments()
    a = detect.moments(df, F.col("x")).select(m, s).first()
    b = df.agg(F.avg("x"), F.stddev_samp("x")).first()
    assert a[0] == pytest.approx(b[0]) and a[1] == pytest.approx(b[1])
    assert detect.sigma_anomalies(spark.createDataFrame([], "x double"), F.col("x")).count() == 0


def test_audit_is_one_scan_without_exchange(spark):
    df = spark.createDataFrame([(1, "a"), (2, "1")], "k int, v string")
    found = detect.audit(df, "k", [detect.Check("structure", "v", ~S.matches(F.col("v"), S.Structure.of(D.INTEGER))), detect.Check("empty", "v", F.col("v") == "")])
    assert [tuple(r) for r in found.collect()] == [(1, "v", "structure", "a")]
    assert "Exchange" not in found._jdf.queryExecution().executedPlan().toString()


def test_view_pages(spark):
    df = spark.range(1000).selectExpr("id", "id * 3 % 1009 as x")
    view = SortedView.of(df, "x", "id", 10, exact=True)
    assert sum(r["n_rows"] for r in view.histogram().collect()) == 1000
    page = [r["x"] for r in view.page(0.5, 15).collect()]
    assert page == sorted(page) and len(page) == 15 and view.bounds[4] < page[0] <= page[-1] <= view.bounds[5]


def test_streams_refuse_unfold(spark, sf):
    from shapeclean.operators.transforms import Unfold
    from shapeclean.streaming import file_stream

    with pytest.raises(ValueError):
        Pipeline((Unfold("event_type", "value", ("click",)),)).apply(file_stream(spark, f"{sf}/events.parquet"))


def test_brute_force_agrees_reads_every_value(spark, sf, monkeypatch):
    from shapeclean.plans import baselines
    from shapeclean.queries import splits

    times = splits.speed_values(spark, sf)["time"]
    early = {r["v"] for r in splits._first(times, "event_id", 30).collect()}
    rows = [r["v"] for r in times.collect()]
    odd, real = next(v for v in rows if v not in early), baselines.brute_force_splits
    monkeypatch.setattr(baselines, "brute_force_splits", lambda v, pieces: [] if v == odd else real(v, pieces))
    assert splits.brute_force_agrees(spark, sf).first()["n_different"] == rows.count(odd)


def test_brute_force_judges_each_distinct_value_once(spark, sf, monkeypatch):
    from shapeclean.plans import baselines
    from shapeclean.queries import splits

    values = splits.speed_values(spark, sf)
    distinct = sum(values[k].select("v").distinct().count() for k in ("time", "date"))
    calls, real = spark.sparkContext.accumulator(0), baselines.brute_force_splits
    monkeypatch.setattr(baselines, "brute_force_splits", lambda v, pieces: calls.add(1) or real(v, pieces))
    assert splits.brute_force_agrees(spark, sf).first()["n_different"] == 0
    assert calls.value == distinct < sum(values[k].count() for k in ("time", "date"))


def test_table_function_covers_every_row(spark, sf):
    from shapeclean.queries.relational import udtf_enumerate

    rows = udtf_enumerate(spark, sf).collect()
    assert sum(r["n_rows"] for r in rows) == spark.read.parquet(f"{sf}/orders.parquet").count() and {r["n"] for r in rows} == {9}


def test_quality_by_flags_is_that_of_pairs(spark):
    df = spark.range(200).selectExpr("id as row_key", "id % 3 = 0 as f", "id % 5 = 0 as t", "id % 7 = 0 as g")
    pairs = lambda flag, kind: df.where(flag).select("row_key", F.lit(kind).alias("kind"))
    want = detect.quality_of_detection(pairs("f", "a").unionByName(pairs("g", "b")), pairs("t", "a").unionByName(pairs("t", "b")))
    got = detect.quality_of_flags(df, [("a", F.col("f"), F.col("t")), ("b", F.col("g"), F.col("t"))])
    assert sorted(map(tuple, got.collect())) == sorted(map(tuple, want.collect()))
