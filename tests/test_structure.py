import itertools
import math

import pytest
from hypothesis import given, settings
from hypothesis import strategies as st

from shapeclean.functions import domains as D
from shapeclean.operators import structure as S

LIB = D.DomainLibrary.default()
DATES = ["1998/01/12", "1997/10/17", "1998/12/04", "2001/11/30"] * 5


def test_worked_example():
    assert S.worked_example(10) == pytest.approx(52.9987, abs=1e-4)


def test_worked_example_of_a_table(spark, sf):
    from shapeclean.queries.structures import dl_paper_example

    rows, n = dl_paper_example(spark, sf).collect(), spark.read.parquet(f"{sf}/orders.parquet").count()
    assert {m: sum(r["n"] for r in rows if r["library_size"] == m) for m in (5, 10, 20)} == {5: n, 10: n, 20: n}
    assert all(any(r["bits"] == round(S.worked_example(m), 6) for r in rows if r["library_size"] == m) for m in (5, 10, 20))


@pytest.mark.parametrize(
    "values, names",
    [
        (["-60", "12", "3"], "Integer"),
        (["SFO", "LAX", "ORD"] * 9 + ["JFK to OAK"], "AllCapsWord"),
        (DATES, "Integer Punctuation Integer Punctuation Integer"),
        (["M", "Tu", "W", "Th"], "CapWord"),
        (["06:22", "17:05"], "Integer Punctuation Integer"),
        (["12.8.15.147", "1.2.3.4"] * 9 + ["host.example.com"], "Double Punctuation Double"),
        (["/a/b/c.html", "/img/logo7.gif"], "Any"),
        (["HTTP"] * 3, "AllCapsWord"),
        (["/1.0"] * 3, "Punctuation Double"),
    ],
)
def test_demonstration_choices(values, names):
    assert " ".join(S.infer_from_values(values, LIB).structure.names) == names


def test_parameters():
    s = S.infer_from_values(["06:22", "17:05"], LIB).structure
    assert [str(x) for x in s.slots] == ["Integer(len 2)", "Punctuation(':')", "Integer(len 2)"]
    year = S.infer_from_values(DATES, LIB).structure.slots[0]
    assert year.mean == pytest.approx(1998.5) and year.length == 4


def test_forms_agree_at_full_recall_and_theory_grows():
    s3, s1 = S.Structure.of(D.INTEGER, D.PUNCTUATION, D.INTEGER), S.Structure.of(D.ANY)
    a, b = (S.description_length(s3, ["1:2", "10:20"], 9, form=f).total for f in ("direct", "ratio"))
    assert a == pytest.approx(b)
    assert S.description_length(s3, ["1:2"], 9).theory > S.description_length(s1, ["1:2"], 9).theory
    any_ = S.description_length(s1, ["abcd", "ab"], 9)
    assert any_.total == pytest.approx(math.log2(9) + math.log2(4) + 3 * math.log2(128))


def _brute(value, lib):
    out = set()
    n = len(value)
    for k in range(1, n + 1):
        for cuts in itertools.combinations(range(1, n), k - 1):
            at = (0, *cuts, n)
            parts = [value[a:b] for a, b in zip(at, at[1:])]
            for ds in itertools.product(*([d for d in lib.domains if d.kind != "free" and d.match(p)] for p in parts)):
                out.add(tuple(d.name for d in ds))
    return out | {("Any",)}


@settings(max_examples=30, deadline=None)
@given(st.text(alphabet="aB1.-", min_size=1, max_size=4))
def test_enumeration_equals_brute_force(value):
    assert S.enumerate_structures(value, LIB, prune=False) == _brute(value, LIB)
    pruned = S.enumerate_structures(value, LIB)
    assert pruned <= _brute(value, LIB)
    by = {d.name: d for d in LIB.domains}
    assert all(not by[b].redundant_after(by[a]) for s in pruned for a, b in zip(s, s[1:]))


def test_overfit_and_minimum_recall():
    values, words = ["UNITED", "DELTA", "AMERICAN", "TWA"] * 8, ["UNITED", "DELTA", "AMERICAN"]
    lib = LIB.with_domain(D.members("DictWord", words, ignore_case=True))
    assert S.infer_from_values(values, lib).structure.names == ("DictWord",)
    assert S.infer_from_values(values, lib, min_recall=0.9).structure.names == ("AllCapsWord",)


def test_cardinalities():
    for d in (D.WORD, D.INTEGER, D.PUNCTUATION):
        assert d.log2_count(2) == pytest.approx(2 * 7 + math.log2(D.sampled_fraction(d, 2, 40_000)), abs=0.3)
    assert D.DOUBLE.log2_count(5) > D.INTEGER.log2_count(5)
    box = D.function("Digits", str.isdigit)
    at0, slope = D.extrapolated_line(box, (1, 2))
    assert 2.5 < slope < 4.2
    assert D.estimated_fraction(box, 12) <= D.estimated_fraction(box, 3)


def test_edge_values():
    for values in ([], [""], ["x"], ["  "], ["é" * 3], ["a" * 5000]):
        assert S.infer_from_values(values, LIB).structure.slots


def test_limit_on_structures():
    with pytest.raises(S.TooManyStructures):
        S.enumerate_structures("a1b2c3d4e5", LIB, prune=False, max_structures=10)


def test_native_parse_equals_search(spark):
    s = S.infer_from_values(DATES, LIB).structure
    bare = S.Structure.of(*(x.domain for x in s.slots))
    rows = [(v,) for v in ["1998/01/12", "x", None, "19998/05/31", "1998//1", ""]]
    df = spark.createDataFrame(rows, "v string")
    for structure in (s, bare):
        got = S.parse_column(df, "v", structure).collect()
        for r in got:
            want = structure.parses(r["v"], 5) if r["v"] else []
            assert (r["parts"] or []) == (want[0] if want else [])
            assert r["status"] == ("missing" if r["v"] is None else "none" if not want else "unique" if len(want) == 1 else "ambiguous")


def test_parse_has_no_python_in_its_plan(spark):
    df = spark.createDataFrame([("1998/01/12",)], "v string")
    plan = S.parse_column(df, "v", S.Structure.of(D.INTEGER, D.PUNCTUATION, D.INTEGER))._jdf.queryExecution().executedPlan().toString()
    assert "Python" not in plan and "Arrow" not in plan


def test_black_box_domain(spark):
    even = S.Structure.of(D.function("Even", lambda v: v.isdigit() and int(v) % 2 == 0))
    df = spark.createDataFrame([("12",), ("13",), (None,)], "v string")
    assert [r[0] for r in df.select(S.matches(df.v, even)).collect()] == [True, False, None]


def test_sample_does_not_depend_on_partitions(spark):
    df = spark.range(500).selectExpr("id", "cast(id * 7 as string) as v")
    assert S.sample_values(df.repartition(1), "v", "id", 20) == S.sample_values(df.repartition(8), "v", "id", 20)
