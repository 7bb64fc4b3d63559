"""Transforms, pipelines and their laws."""

from __future__ import annotations

from pyspark.sql import DataFrame, SparkSession
from pyspark.sql import functions as F

from ..operators.transforms import Add, Copy, Divide, Drop, Fold, Format, FormatUdf, Merge, Select, Split, Unfold, Unroll, flatten, unflatten
from ..plans.pipeline import Pipeline
from ..sources import fixture, table
from .base import query

PRIORITIES = ("1-URGENT", "2-HIGH", "3-MEDIUM", "4-NOT SPECIFIED", "5-LOW")
WIDE = ("urgent", "high", "medium", "unspecified", "low")


def _wide(spark, sf_dir):
    return fixture(spark, sf_dir, "scores_wide")


@query("SELECT c_custkey, regexp_replace(c_name, 'Customer#', 'C-', 'g') AS c_name FROM customer")
def t_format_regex(spark: SparkSession, sf_dir: str) -> DataFrame:
    return Pipeline().then(Format.regex("c_name", "Customer#", "C-")).apply(table(spark, sf_dir, "customer").select("c_custkey", "c_name"))


@query("SELECT l_orderkey, round(sum(l_quantity * 2 + 1), 6) AS total FROM lineitem GROUP BY l_orderkey")
def t_format_arith(spark, sf_dir):
    p = Pipeline().then(Format.arith("l_quantity", "*", 2), Format.arith("l_quantity", "+", 1))
    return p.apply(table(spark, sf_dir, "lineitem").select("l_orderkey", "l_quantity")).groupBy("l_orderkey").agg(F.round(F.sum("l_quantity"), 6).alias("total"))


@query("SELECT p_partkey, array_to_string(list_reverse(string_split(p_name, ' ')), ' ') AS p_name FROM part")
def t_format_udf(spark, sf_dir):
    return FormatUdf("p_name", lambda s: s.map(lambda v: None if v is None else " ".join(v.split(" ")[::-1]))).apply(table(spark, sf_dir, "part").select("p_partkey", "p_name"))


@query("SELECT o_custkey, 'scores.urgent=' || CAST(urgent AS varchar) AS urgent, 'scores.low=' || CAST(low AS varchar) AS low FROM scores_wide", "scores_wide")
def t_format_demote(spark, sf_dir):
    p = Pipeline().then(*(Format.demote(c, "{table}.{column}={value}", "scores") for c in ("urgent", "low")))
    return p.apply(_wide(spark, sf_dir)).select("o_custkey", "urgent", "low")


@query("SELECT s_suppkey, s_name, 'x' AS tag, CAST(s_suppkey * 10 AS bigint) AS serial FROM supplier")
def t_add(spark, sf_dir):
    return Pipeline().then(Add("tag", "x"), Add("serial", "s_suppkey * 10", True)).apply(table(spark, sf_dir, "supplier").select("s_suppkey", "s_name"))


@query("SELECT n_nationkey, n_regionkey FROM nation")
def t_drop(spark, sf_dir):
    return Drop("n_name").apply(table(spark, sf_dir, "nation").select("n_nationkey", "n_name", "n_regionkey"))


@query("SELECT p_partkey, p_brand, p_brand AS brand_copy FROM part")
def t_copy(spark, sf_dir):
    return Copy("p_brand", "brand_copy").apply(table(spark, sf_dir, "part").select("p_partkey", "p_brand"))


@query("""SELECT p_partkey, coalesce(CASE WHEN p_partkey % 2 = 0 THEN p_brand END, '') || '-' || p_type AS merged, CASE WHEN p_partkey % 2 = 0 THEN p_brand END || '-' || p_type AS merged_or_null FROM part""")
def t_merge(spark, sf_dir):
    part = table(spark, sf_dir, "part").select("p_partkey", F.when(F.col("p_partkey") % 2 == 0, F.col("p_brand")).alias("b"), "p_type")
    p = Pipeline().then(Copy("b", "b2"), Copy("p_type", "t2"), Merge("b", "p_type", "merged", "-"), Merge("b2", "t2", "merged_or_null", "-", "null"))
    return p.apply(part)


@query("SELECT c_custkey, substr(c_name, 1, 8) AS word, substr(c_name, 9) AS rest FROM customer")
def t_split_pos(spark, sf_dir):
    return Split.at("c_name", 8, ["word", "rest"]).apply(table(spark, sf_dir, "customer").select("c_custkey", "c_name"))


@query("SELECT o_orderkey, split_part(o_orderpriority, '-', 1) AS rank, split_part(o_orderpriority, '-', 2) AS label FROM orders")
def t_split_regex(spark, sf_dir):
    return Split.regex("o_orderpriority", "-", ["rank", "label"]).apply(table(spark, sf_dir, "orders").select("o_orderkey", "o_orderpriority"))


@query("SELECT o_orderkey, split_part(line, ',', 1) AS k, split_part(line, ',', 2) AS cust, split_part(line, ',', 3) AS status, split_part(line, ',', 4) AS ymd, split_part(line, ',', 5) AS priority FROM wide_line", "wide_line")
def t_split_delims(spark, sf_dir):
    return Split.delims("line", [","] * 4, ["k", "cust", "status", "ymd", "priority"]).apply(fixture(spark, sf_dir, "wide_line"))


@query("SELECT p_partkey, CASE WHEN full_name LIKE '%, %' THEN full_name END AS last_first, CASE WHEN full_name LIKE '%, %' THEN NULL ELSE full_name END AS first_last FROM names_like", "names_like")
def t_divide(spark, sf_dir):
    return Divide("full_name", "full_name LIKE '%, %'", ("last_first", "first_last")).apply(fixture(spark, sf_dir, "names_like"))


@query("""SELECT l_orderkey, l_linenumber, l_partkey, l_quantity AS value FROM lineitem UNION ALL SELECT l_orderkey, l_linenumber, l_partkey, l_discount FROM lineitem
    UNION ALL SELECT l_orderkey, l_linenumber, l_partkey, l_tax FROM lineitem""")
def t_fold(spark, sf_dir):
    return Fold(("l_quantity", "l_discount", "l_tax")).apply(table(spark, sf_dir, "lineitem").select("l_orderkey", "l_linenumber", "l_partkey", "l_quantity", "l_discount", "l_tax"))


_FOLDED = " UNION ALL ".join(f"SELECT o_custkey, '{c}' AS name, CAST({c} AS bigint) AS value FROM scores_wide" for c in WIDE)


@query(_FOLDED, "scores_wide")
def t_fold_named(spark, sf_dir):
    return Fold(WIDE, "value", "name").apply(_wide(spark, sf_dir))


_UNFOLDED = ", ".join(f"CAST(min(CASE WHEN o_orderpriority = '{p}' THEN n_orders END) AS bigint) AS \"{p}\"" for p in PRIORITIES)


@query(f"SELECT o_custkey, {_UNFOLDED} FROM scores_long GROUP BY o_custkey", "scores_long")
def t_unfold(spark, sf_dir):
    return Unfold("o_orderpriority", "n_orders").apply(fixture(spark, sf_dir, "scores_long"))


@query(f"SELECT o_custkey, {_UNFOLDED} FROM scores_long GROUP BY o_custkey", "scores_long")
def t_unfold_map(spark, sf_dir):
    p = Pipeline().then(Unfold("o_orderpriority", "n_orders", rolled_up="all"), Unroll("all", PRIORITIES))
    return p.apply(fixture(spark, sf_dir, "scores_long"))


@query("""WITH d AS (SELECT * FROM scores_long), few AS (SELECT DISTINCT o_orderpriority AS p FROM d WHERE o_custkey < 3), more AS (SELECT DISTINCT o_orderpriority AS p FROM d WHERE o_custkey < 30)
    SELECT o_custkey, name, min(CASE WHEN o_orderpriority = name THEN n_orders END) AS n_orders, name IN (SELECT p FROM few) AS early
    FROM d, (SELECT p AS name FROM few UNION SELECT p FROM more) GROUP BY o_custkey, name""", "scores_long")
def t_unfold_progressive(spark, sf_dir):
    """Columns are added as more rows are read: those of the first customers' values, then those of ten times as many, behind them. As a row per cell."""
    long = fixture(spark, sf_dir, "scores_long")
    few = Unfold("o_orderpriority", "n_orders").seen(long.where("o_custkey < 3"))
    more = few.seen(long.where("o_custkey < 30"))
    assert more.names[: len(few.names)] == few.names
    cells = Fold(more.names, "n_orders", "name").apply(more.apply(long))
    return cells.withColumn("early", F.col("name").isin(list(few.names)))


@query("SELECT l_suppkey, CAST(sum(CASE WHEN l_returnflag = 'A' THEN n END) AS bigint) AS \"A\", CAST(sum(CASE WHEN l_returnflag = 'N' THEN n END) AS bigint) AS \"N\", CAST(sum(CASE WHEN l_returnflag = 'R' THEN n END) AS bigint) AS \"R\" FROM flag_counts GROUP BY l_suppkey", "flag_counts")
def t_unfold_three(spark, sf_dir):
    return Unfold("l_returnflag", "n", ("A", "N", "R")).apply(fixture(spark, sf_dir, "flag_counts"))


@query("SELECT o_orderkey, o_totalprice FROM orders WHERE o_totalprice > 250000 AND o_orderstatus = 'F'")
def t_select(spark, sf_dir):
    p = Pipeline().then(Select("o_totalprice > 250000", ("o_totalprice",)), Select("o_orderstatus = 'F'", ("o_orderstatus",)))
    return p.apply(table(spark, sf_dir, "orders")).select("o_orderkey", "o_totalprice")


@query(_FOLDED.replace("CAST({c} AS bigint)", "x").replace(" AS bigint) AS value", " AS varchar) AS value").replace("SELECT o_custkey, '", "SELECT o_custkey, '"), "scores_wide")
def t_flatten(spark, sf_dir):
    # A null cell has no name in it once it is demoted; the name comes from the fold instead.
    wide = _wide(spark, sf_dir)
    flat = Pipeline().then(*flatten(WIDE)).apply(wide).where("value is not null")
    nulls = Fold(WIDE, "value", "name").apply(wide).where("value is null").select("o_custkey", "name", F.lit(None).cast("string").alias("value"))
    return flat.unionByName(nulls)


@query(f"SELECT o_custkey, {_UNFOLDED} FROM scores_long GROUP BY o_custkey", "scores_long")
def t_unflatten(spark, sf_dir):
    return Pipeline().then(*unflatten("o_orderpriority", "n_orders", PRIORITIES)).apply(fixture(spark, sf_dir, "scores_long"))


NAME_STEPS = (
    Divide("full_name", "full_name LIKE '%, %'", ("swapped", "plain")),
    Split.delims("swapped", [", "], ["last", "first"]),
    Merge("first", "last", "joined", " ", "null"),
    Format.expr("joined", "coalesce(joined, plain)"),
    Drop("plain"),
)


@query("SELECT p_partkey, p_name AS joined FROM part")
def t_name_cleanup(spark, sf_dir):
    return Pipeline(NAME_STEPS).apply(fixture(spark, sf_dir, "names_like"))


@query("SELECT p_partkey, CASE WHEN p_partkey % 2 = 1 THEN full_name END AS swapped, CASE WHEN p_partkey % 2 = 0 THEN full_name END AS plain FROM names_like", "names_like")
def t_name_divide(spark, sf_dir):
    return NAME_STEPS[0].apply(fixture(spark, sf_dir, "names_like"))


ROUTE_STEPS = (
    Split.regex("source", " to ", ["from_code", "to_code"]),
    Format.expr("to_code", "coalesce(to_code, dest)"),
    Drop("dest"),
)


@query("""SELECT flight_id, split_part(source, ' to ', 1) AS from_code, CASE WHEN dest = '' THEN split_part(source, ' to ', 2) ELSE dest END AS to_code FROM flights_like""", "flights_like")
def t_route_repair(spark, sf_dir):
    return Pipeline(ROUTE_STEPS).apply(fixture(spark, sf_dir, "flights_like").select("flight_id", "source", "dest"))


# --- laws: each gives the number of rows that differ, which is 0 ------------------------------------------------------------


def _differing(a: DataFrame, b: DataFrame) -> DataFrame:
    b = b.select(*a.columns)
    return a.exceptAll(b).unionAll(b.exceptAll(a)).agg(F.count("*").alias("n_different"))


_ZERO = "SELECT CAST(0 AS bigint) AS n_different"


@query(_ZERO)
def undo_equivalence(spark, sf_dir):
    flights = fixture(spark, sf_dir, "flights_like")
    p = Pipeline(ROUTE_STEPS)
    return _differing(p.then(Format.regex("carrier", "O", "0")).undo().apply(flights), p.undo(2).redo().apply(flights))


@query(_ZERO)
def undo_middle_equivalence(spark, sf_dir):
    names = fixture(spark, sf_dir, "names_like")
    p = Pipeline((Add("x", "1"), Copy("full_name", "kept"), Format.regex("full_name", ",", ";")))
    return _differing(p.undo(1).apply(names), Pipeline((p.steps[0], p.steps[2])).apply(names))


@query(_ZERO)
def macro_roundtrip(spark, sf_dir):
    p, names = Pipeline(NAME_STEPS), fixture(spark, sf_dir, "names_like")
    return _differing(p.apply(names), Pipeline.from_macro(p.to_macro()).apply(names))


@query(_ZERO)
def compiled_sql_equivalence(spark, sf_dir):
    p, flights = Pipeline(ROUTE_STEPS), fixture(spark, sf_dir, "flights_like")
    return _differing(p.apply(flights), spark.sql(p.to_sql("{flights}", flights.columns), flights=flights))


@query(_ZERO)
def compiled_script_equivalence(spark, sf_dir):
    p, names, scope = Pipeline(NAME_STEPS), fixture(spark, sf_dir, "names_like"), {}
    exec(p.to_script("run"), scope)
    return _differing(p.apply(names), scope["run"](names))


@query(_ZERO)
def simplify_equivalence(spark, sf_dir):
    p = Pipeline((
        Add("x", "1"), Copy("carrier", "c1"), Copy("c1", "c2"), Drop("c1"), Drop("x"), Format.regex("day", "T", "t"), Fold(("dept_sch", "arr_sch"), "at"),
        Select("flight_id % 3 = 0", ("flight_id",)), Select("carrier <> 'MACHINERY'"), Add("y", "2"), Divide("c2", "y = '2'", ("c3", "c4")), Drop("y"),
    ))
    flights = fixture(spark, sf_dir, "flights_like")
    return _differing(p.apply(flights), p.simplify().apply(flights))


@query(_ZERO)
def fold_unfold_roundtrip(spark, sf_dir):
    wide = _wide(spark, sf_dir)
    return _differing(wide, Pipeline((Fold(WIDE, "value", "name"), Unfold("name", "value", WIDE))).apply(wide))


@query(_ZERO)
def split_merge_roundtrip(spark, sf_dir):
    part = table(spark, sf_dir, "part").select("p_partkey", "p_brand", "p_type")
    return _differing(part, Pipeline((Merge("p_brand", "p_type", "m", "|"), Split.delims("m", ["|"], ["p_brand", "p_type"]))).apply(part))


@query(_ZERO)
def divide_coalesce(spark, sf_dir):
    names = fixture(spark, sf_dir, "names_like")
    p = Pipeline((NAME_STEPS[0], Add("full_name", "coalesce(swapped, plain)", True), Drop("swapped"), Drop("plain")))
    return _differing(names, p.apply(names))


@query("SELECT CAST(count(*) * 3 AS bigint) AS n_rows FROM lineitem")
def fold_multiplies_rows(spark, sf_dir):
    return Fold(("l_quantity", "l_discount", "l_tax")).apply(table(spark, sf_dir, "lineitem")).agg(F.count("*").alias("n_rows"))


@query("SELECT o_orderkey, o_totalprice, 'x' AS tag FROM orders WHERE o_orderkey >= (SELECT max(o_orderkey) - 9 FROM orders) ORDER BY o_orderkey")
def pipeline_preview(spark, sf_dir):
    """The display path: rows past a selection that the first rows don't meet."""
    orders = table(spark, sf_dir, "orders").select("o_orderkey", "o_totalprice")
    last = orders.agg(F.max("o_orderkey")).first()[0]
    return Pipeline((Select(f"o_orderkey >= {last} - 9"), Add("tag", "x"))).preview(orders, 20)
