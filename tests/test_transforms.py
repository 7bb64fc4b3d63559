import pytest

from shapeclean.operators.transforms import Add, Copy, Divide, Drop, Fold, Format, Merge, Select, Split, Unfold
from shapeclean.plans.pipeline import Pipeline, SnapshotHistory


def rows(df):
    return sorted(map(tuple, df.collect()), key=repr)


@pytest.fixture(scope="module")
def df(spark):
    return spark.createDataFrame([(1, "a,b", None), (2, "c", "z"), (3, None, "y")], "k int, v string, w string")


def test_null_policies(df):
    assert rows(Merge("v", "w", "m", "-").apply(df)) == [(1, "a,b-"), (2, "c-z"), (3, "-y")]
    assert rows(Merge("v", "w", "m", "-", "null").apply(df)) == [(1, None), (2, "c-z"), (3, None)]
    assert rows(Divide("v", "v like 'a%'", ("l", "r")).apply(df)) == [(1, None, "a,b", None), (2, "z", None, "c"), (3, "y", None, None)]
    assert len(rows(Fold(("v", "w")).apply(df))) == 6
    assert rows(Split.delims("v", [","], ["l", "r"]).apply(df).drop("w")) == [(1, "a", "b"), (2, "c", None), (3, None, None)]


def test_unfold_duplicates(spark):
    d = spark.createDataFrame([(1, "x", 5), (1, "x", 3), (1, "y", 9)], "k int, n string, v int")
    assert rows(Unfold("n", "v", ("x", "y")).apply(d)) == [(1, 3, 9)]
    with pytest.raises(ValueError):
        Unfold("n", "v", ("x", "y"), duplicates="error").apply(d)
    assert rows(Unfold("n", "v", ("x",), duplicates="collect").apply(d)) == [(1, [3, 5])]


def test_unknown_column_and_needed_undo(df):
    with pytest.raises(ValueError):
        Drop("nope").apply(df)
    p = Pipeline((Copy("v", "c"), Format.regex("c", "a", "b")))
    with pytest.raises(ValueError):
        p.undo(0)
    assert p.undo().redo() == Pipeline(p.steps)


def test_columns_without_a_job(df):
    for step in (Format.regex("v", "a", "b"), Add("x", 1), Drop("v"), Copy("v", "c"), Merge("v", "w", "m"), Split.at("v", 1, ["l", "r"]), Divide("v", "v = 'c'", ("l", "r")), Fold(("v", "w"), "x", "n"), Unfold("v", "w", ("a", "b")), Select("k > 1")):
        assert step.columns(df.columns) == step.apply(df).columns, step


def test_sql_macro_and_script(spark, df):
    p = Pipeline((Format.demote("v", "{table}.{column}={value}", "t"), Fold(("v", "w"), "x", "n"), Select("x is not null", ("x",)), Add("c", "it's")))
    want = rows(p.apply(df))
    assert rows(spark.sql(p.to_sql("{d}", df.columns), d=df)) == want
    assert rows(Pipeline.from_macro(p.to_macro()).apply(df)) == want
    scope = {}
    exec(p.to_script(), scope)
    assert rows(scope["transform"](df)) == want


def test_simplify(df):
    p = Pipeline((Add("x", 1), Drop("x"), Copy("v", "a"), Copy("a", "b"), Drop("a"), Select("k > 1", ("k",)), Select("k < 3", ("k",))))
    assert rows(p.apply(df)) == rows(p.simplify().apply(df))
    assert len(p.simplify().steps) == 2


def test_physical_undo(df, tmp_path):
    h = SnapshotHistory(df, str(tmp_path))
    h.then(Drop("w"))
    h.undo()
    assert rows(h.latest()) == rows(df)


def test_edge_tables(spark):
    empty = spark.createDataFrame([], "k int, v string, w string")
    for step in (Merge("v", "w", "m"), Fold(("v", "w")), Unfold("v", "w"), Split.regex("v", ",", ["l", "r"])):
        assert step.apply(empty).count() == 0
