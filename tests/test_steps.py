"""Laws over random step lists, split by example as a step, states that merge, and inputs past every former bound."""

import hashlib
import random

import pytest
from pyspark.sql import functions as F

from shapeclean.functions import domains as D
from shapeclean.operators import detect
from shapeclean.operators import split as X
from shapeclean.operators import structure as S
from shapeclean.operators.transforms import Add, Copy, Divide, Drop, Fold, Format, Merge, Select, Split, Unfold, names_in
from shapeclean.plans.pipeline import Pipeline


def rows(df):
    return sorted((repr(tuple(r[c] for c in sorted(df.columns))) for r in df.collect()))


@pytest.fixture(scope="module")
def df(spark):
    return spark.createDataFrame([(1, "a,b", "1"), (2, "c", "2"), (3, None, "1"), (4, "d,e", None)], "k int, v string, w string")


def test_names_in_expressions():
    assert names_in("concat(`a b`, 'it\\'s x', T.y) > r'\\d q' and Z = \"u\"") == {"concat", "a b", "t", "y", "and", "z"}
    assert Divide("v", "x = 1", ("l", "r")).mentions >= {"v", "x"} and Add("n", "x").mentions == frozenset()


def random_steps(rng, columns):
    """Steps that can run on the columns, some of which read others' columns in their expressions only."""
    steps, now = [], list(columns)
    for n in range(rng.randint(2, 6)):
        c, d = rng.choice(now), rng.choice(now)
        new = f"n{n}"
        step = rng.choice((
            lambda: Add(new, "1"), lambda: Add(new, f"concat(`{c}`, '!')", True), lambda: Copy(c, new), lambda: Format.expr(c, f"concat(`{c}`, '-', `{d}`)"),
            lambda: Format(c, f"upper(`{d}`)", new), lambda: Select(f"`{c}` is not null or `{d}` = '1'"), lambda: Divide(c, f"`{d}` = '1'", (new, new + "r")), lambda: Drop(c),
            lambda: Merge(c, d, new) if c != d else Copy(c, new), lambda: Split.delims(c, [","], [new, new + "r"]),
        ))()
        after = step.columns(now)
        if "k" in after and len(after) > 1:
            steps.append(step)
            now = after
    return steps


def test_simplify_and_undo_of_random_lists(df):
    rng, refused, undone = random.Random(11), 0, 0
    for _ in range(25):
        p = Pipeline(tuple(random_steps(rng, df.columns)))
        want = p.apply(df)
        simple = p.simplify()
        assert sorted(simple.apply(df).columns) == sorted(want.columns) and rows(simple.apply(df)) == rows(want), p
        for at in range(len(p.steps)):
            try:
                less = p.undo(at)
            except ValueError:
                refused += 1
                continue
            undone += 1
            less.apply(df).schema  # it can run
            assert less.steps == p.steps[:at] + p.steps[at + 1 :] and less.redo() == p
    assert refused > 5 and undone > 5


def test_undo_and_simplify_see_names_in_expressions(df):
    p = Pipeline((Add("x", 1), Divide("v", "x = 1", ("l", "r")), Drop("x")))
    assert rows(p.simplify().apply(df)) == rows(p.apply(df))
    for user in (Select("X = 1"), Divide("v", "`x` = 1", ("l", "r")), Format.expr("v", "concat(v, x)"), Add("y", "x + 1", True)):
        with pytest.raises(ValueError):
            Pipeline((Add("x", 1), user)).undo(0)
    Pipeline((Add("x", 1), Add("x", 2), Select("x = 2"))).undo(0)


def test_preview_goes_on_until_rows_are_there(spark):
    ids = spark.range(1000).withColumn("t", F.col("id").cast("string"))
    p = Pipeline((Select("id > 500"), Add("x", "1"), Fold(("t", "x"))))
    assert p.preview(ids, 5).count() == 5
    late = Pipeline((Add("x", "1"), Copy("x", "y")))
    assert "LocalLimit" in late.preview(ids, 5)._jdf.queryExecution().optimizedPlan().toString()


def test_split_by_example_as_a_step(spark):
    rows_ = [(1, "MAA to SIN"), (2, "JFK / SFO"), (3, "no"), (4, None)]
    df = spark.createDataFrame(rows_, "k int, route string")
    step = X.SplitByExample.taught("route", ["a", "g", "b"], [["MAA", " to ", "SIN"], ["LAX", " - ", "ORD"], ["SEA", " / ", "OAK"]], D.DomainLibrary.default(), "status")
    p = Pipeline((step, Drop("g")))
    want = [(1, "MAA", "SIN", "unique"), (2, "JFK", "SFO", "unique"), (3, None, None, "none"), (4, None, None, "missing")]
    scope = {}
    exec(p.to_script(), scope)
    for got in (p.apply(df), Pipeline.from_macro(p.to_macro()).apply(df), spark.sql(p.to_sql("{d}", df.columns), d=df), scope["transform"](df)):
        assert got.columns == step.columns(df.columns)[:2] + ["b", "status"] and sorted(map(tuple, got.collect())) == want
    assert p.undo(1).steps == (step,)
    with pytest.raises(ValueError):
        p.undo(0)
    with pytest.raises(ValueError):
        X.SplitSpec((S.Structure.of(D.function("P", str.isalpha)),)).to_json()


def test_reinference_after_a_split(spark):
    odd = max(range(300), key=lambda k: hashlib.md5(str(k).encode()).hexdigest())  # not in the sample
    df = spark.createDataFrame([(k, f"{1990 + k % 9}{'8' if k == odd else ''}/0{1 + k % 9}") for k in range(300)], "k int, d string")
    p = Pipeline((Split.delims("d", ["/"], ["year", "month"]),))
    found = p.reinfer(df, "k", D.DomainLibrary.default())
    assert {c: str(x.structure) for c, x in found.items()}["month"] == "Integer(len 2)"
    bad = p.audit_inferred(df, "k", D.DomainLibrary.default()).collect()
    assert [(r["row_key"], r["column"]) for r in bad] == [(odd, "year")]


def test_long_values_go_to_the_search(spark):
    pieces = (S.Structure.of(D.ANY), S.Structure((S.Slot(D.PUNCTUATION, const="=>"),)), S.Structure.of(D.ANY), S.Structure((S.Slot(D.PUNCTUATION, const=";"),)), S.Structure.of(D.INTEGER))
    spec = X.SplitSpec(pieces, (70.0, 0.0, 70.0, 0.0, 10.0))
    assert spec.max_value == X.MAX_VALUE
    long = "x" * 5000
    df = spark.createDataFrame([(1, "a=>b;1"), (2, f"{long}=>{long};12"), (3, None)], "k int, v string")
    got = {r["k"]: r for r in X.split_by_example(df, "v", spec, ["a", "m", "b", "n", "c"], "s").collect()}
    assert got[1]["a"] == "a" and (got[2]["a"], got[2]["b"], got[2]["c"], got[2]["s"]) == (long, long, "12", "unique") and got[3]["s"] == "missing"


def test_native_structures_are_told_by_one_expression():
    rng = random.Random(5)
    s = S.Structure((S.Slot(D.INTEGER), S.Slot(D.PUNCTUATION, const=" "), S.Slot(D.INTEGER)))
    for _ in range(300):
        v = "".join(rng.choice("12 -a") for _ in range(rng.randint(0, 6)))
        assert bool(s.accepts(v)) == bool(s.parses(v, 1))


def test_statistics_merge_in_any_order():
    pieces, parts = [str(x) for x in (5, 7, 11, 2, 9)], []
    for part in (pieces[:2], pieces[2:]):
        state = None
        for piece in part:
            state = D.INTEGER.update(state, piece)
        parts.append(state)
    whole, again = parts[0].merge(parts[1]), parts[1].merge(parts[0])
    assert whole == again and whole.n == 5 and whole.mean == pytest.approx(6.8) and whole.stddev == pytest.approx(3.4928, abs=1e-3)
    assert whole.const is None and whole.length is None and parts[0].length == 1 and D.Statistics().merge(whole) == whole
    one, many = D.INTEGER.confidence(10.0, 0.0, 1.0), D.INTEGER.confidence(10.0, 0.0, 1.0, data_size=100)
    assert one == pytest.approx(0.99) and one > many == pytest.approx(0.99**100)


def test_all_shapes_count(spark):
    values = ["ab1"] * 5 + ["cd2"] * 4 + [f"{'x' * k}9" for k in range(3, 30)] + ["-", "?", "!!"]
    df = spark.createDataFrame([(v,) for v in values], "v string")
    few, all_ = (S.infer_from_shapes(df, "v", D.DomainLibrary.default(), max_shapes=n) for n in (1, 1000))
    assert few.score.n == all_.score.n == len(values) and few.structure.names == ("Any",) or few.score.recall < 1
    structure = S.Structure.of(D.WORD, D.INTEGER)
    told = S.weighed(structure, spark.createDataFrame([(v, 1) for v in values], "example string, n long"), 9)
    want = S.description_length(structure, values, 9)
    assert (told.total, told.recall, told.n) == (pytest.approx(want.total), pytest.approx(want.recall), want.n)


def test_bloom_finds_what_exact_finds(spark):
    df = spark.range(5000).selectExpr("case when id % 50 = 0 then id % 100 else id + 100000 end as k", "'x' as v")
    found = [rows(detect.duplicate_anomalies(df, ["k"], method)) for method in ("exact", "hash64", "bloom")]
    assert found[0] == found[1] == found[2] and len(found[0]) == 2
    assert detect.duplicate_anomalies(df.limit(0), ["k"], "bloom").count() == 0


def test_lines_source_keeps_text(spark, tmp_path):
    from shapeclean.sources.tables import LinesSource

    spark.dataSource.register(LinesSource)
    (tmp_path / "x.txt").write_text("héllo\n数据\n", encoding="utf-8")
    assert [r["value"] for r in spark.read.format("text_lines").option("path", str(tmp_path / "x.txt")).load().collect()] == ["héllo", "数据"]


def test_progressive_unfold_only_adds(spark):
    d = spark.createDataFrame([(1, "x", 5), (2, "y", 9), (3, "a", 1)], "k int, n string, v int")
    first = Unfold("n", "v").seen(d.where("k = 1"))
    more = first.seen(d)
    assert first.names == ("x",) and more.names == ("x", "a", "y") and more.columns(d.columns) == more.apply(d).columns
