"""Splits by example, their search orders, and black-box domains."""

from __future__ import annotations

from pyspark.sql import DataFrame
from pyspark.sql import functions as F

from ..functions import domains as D
from ..operators import split as X
from ..operators import structure as S
from ..operators.transforms import Drop, Format, Split
from ..plans.pipeline import Pipeline
from ..sources import fixture
from .base import query

FREE, INT, DBL = S.Structure.of(D.ANY), S.Structure.of(D.INTEGER), S.Structure.of(D.DOUBLE)


def const(text: str) -> S.Structure:
    return S.Structure((S.Slot(D.PUNCTUATION, const=text),))


def several(*slots: D.Domain | str) -> S.Structure:
    return S.Structure(tuple(S.Slot(D.PUNCTUATION, const=x) if isinstance(x, str) else S.Slot(x) for x in slots))


def spec(pieces: list[S.Structure], example: list[str]) -> X.SplitSpec:
    return X.SplitSpec(tuple(pieces), tuple(X.specificity(p, [x]) for p, x in zip(pieces, example)))


_ADDRESS = several(D.DOUBLE, ".", D.DOUBLE)
_EXAMPLE = ["12.8.15.14", ' - - [', '01/May/2000:10:00:00] "GET /a/p1.html HTTP/1.0" ', "404 306"]
#: The split-speed rows: pieces, and an example cut into them.
SPEED = {
    "time": spec([INT, const(":"), INT], ["8", ":", "45"]),
    "date": spec([INT, const("/"), INT, const("/"), INT], ["1997", "/", "10", "/", "23"]),
    "log3": spec([_ADDRESS, const(" - - ["), FREE], [*_EXAMPLE[:2], "".join(_EXAMPLE[2:])]),
    "log4": spec([_ADDRESS, const(" - - ["), FREE, several(D.INTEGER, " ", D.INTEGER)], _EXAMPLE),
    "log4q": spec([_ADDRESS, const(" - - ["), FREE, const('" '), several(D.INTEGER, " ", D.INTEGER)], [*_EXAMPLE[:2], _EXAMPLE[2][:-2], '" ', "404 306"]),
    "log6": spec(
        [_ADDRESS, const(" - - ["), several(D.INTEGER, "/", D.WORD, "/", D.INTEGER, ":", D.INTEGER, ":", D.INTEGER, ":", D.INTEGER, "] "), const('"GET '), FREE, several(D.INTEGER, " ", D.INTEGER)],
        ["12.8.15.14", " - - [", "01/May/2000:10:00:00] ", '"GET ', '/a/p1.html HTTP/1.0" ', "404 306"],
    ),
}


def speed_values(spark, sf_dir) -> dict[str, DataFrame]:
    """A column `v` for each row of the comparison."""
    log = fixture(spark, sf_dir, "log_like").select("event_id", F.col("line").alias("v"))
    flights = fixture(spark, sf_dir, "flights_like")
    out = {"time": flights.select(F.col("flight_id").alias("event_id"), F.col("dept_sch").alias("v")), "date": flights.select(F.col("flight_id").alias("event_id"), F.col("flight_date").alias("v"))}
    return out | {k: log for k in SPEED if k.startswith("log")}


def _first(df: DataFrame, key: str, n: int) -> DataFrame:
    return df.orderBy(F.md5(F.col(key).cast("string")), key).limit(n)


def taught(df: DataFrame, key: str, column: str, cut: str, names: list[str], library: D.DomainLibrary, n: int = 16) -> DataFrame:
    """Splits all rows by structures inferred from n examples; the cuts that a user would mark are the groups of `cut`."""
    examples = [[r[k] for k in range(len(names))] for r in _first(df, key, n).select(*(F.regexp_extract(column, cut, k + 1) for k in range(len(names)))).collect()]
    return X.split_by_example(df, column, X.infer_split(examples, library), names, keep_status="status")


def _taught_sql(source: str, key: str, column: str, cut: str, names: list[str]) -> str:
    return f"SELECT {key}, {', '.join(f'''regexp_extract({column}, '{cut}', {k + 1}) AS {n}''' for k, n in enumerate(names))}, 'unique' AS status FROM {source}"


_LIBRARY = D.DomainLibrary.default()
for _name, _source, _key, _column, _cut, _names in (
    ("t_split_example_payroll", "payroll_like", "p_partkey", "entry", r"^(.* )(, [$][0-9,]+)$", ["person", "pay"]),
    ("t_split_example_routes", "routes_like", "o_orderkey", "route", r"^([A-Z]+)( [^A-Z]+ )([A-Z]+)$", ["from_code", "glue", "to_code"]),
    ("t_split_example_address", "address_like", "c_custkey", "address", r"^([^,]+ )(, [A-Z]+ )(, [A-Z]+ [0-9]+)$", ["street", "city", "zip"]),
    ("t_split_example_clock", "clock_like", "event_id", "stamp", r"^([A-Za-z]+ )([A-Za-z]+ )([0-9]+ )([0-9:]+ )([0-9]+)$", ["day", "month", "dom", "at", "year"]),
    ("t_split_example_listing", "listing_like", "o_orderkey", "listing", r"^([a-z]+ [a-z]+)( by )(Brand#[0-9]+)(, et[.] al )([A-Z ]+)( [(])([0-9/]+)([)] )([$][0-9.]+)$", ["title", "g1", "author", "g2", "kind", "g3", "published", "g4", "price"]),
    ("t_split_word_time", "word_time_like", "event_id", "v", r"^([0-9]+)( )([A-Za-z]+)( )([0-9:]+)$", ["dom", "g1", "month", "g2", "at"]),
):

    def _run(spark, sf_dir, source=_source, key=_key, column=_column, cut=_cut, names=_names):
        return taught(fixture(spark, sf_dir, source), key, column, cut, names, _LIBRARY)

    _run.__name__ = _name
    query(_taught_sql(_source, _key, _column, _cut, _names), _source)(_run)


#: More splits than any search within its budget can find: the sets are compared whole.
_ALL = 1 << 30


def _counted(df: DataFrame, judge, kind: str) -> DataFrame:
    """(n, x): judge's verdict on each distinct value of `v`, in Arrow batches, and the number of its rows. Null has no split in any search."""
    import pandas as pd

    # A filter on the verdict of a deterministic function would be pushed below the grouping, to every row.
    of = F.pandas_udf(lambda values: pd.DataFrame([judge(v) for v in values], columns=[c.split()[0] for c in kind.split(", ")]), kind).asNondeterministic()
    values = df.where("v is not null").groupBy("v").agg(F.count("*").alias("n"))
    return values.repartition(4 * df.sparkSession.sparkContext.defaultParallelism, "v").select("n", of("v").alias("x"))


def _orders_judge(split: X.SplitSpec, orders: list[str], budget: int):
    def judge(v: str) -> tuple[bool, bool]:
        found = []
        for name in orders:
            try:
                found.append(sorted(X.ORDERS[name](v, split, X.Counter(budget=budget), limit=_ALL)))
            except X.OutOfBudget:
                return False, True
        return any(f != found[0] for f in found), False

    return judge


@query("""SELECT 'date' AS structure, count(*) AS n_rows, CAST(0 AS bigint) AS n_different, CAST(0 AS bigint) AS n_over_budget FROM flights_like UNION ALL SELECT 'time', count(*), 0, 0 FROM flights_like
    UNION ALL SELECT name, count(*), 0, 0 FROM log_like, (VALUES ('log3'), ('log4'), ('log4q'), ('log6')) t(name) GROUP BY name""", "flights_like", "log_like")
def split_orders_agree(spark, sf_dir):
    """By row of the comparison: rows whose sets of splits differ between the search orders. All three for times and dates; the least specific first runs out of any budget on log lines."""
    out = None
    for name, df in speed_values(spark, sf_dir).items():
        orders = list(X.ORDERS) if name in ("time", "date") else ["left_right", "most_specific"]
        found = _counted(df, _orders_judge(SPEED[name], orders, 1_000_000), "different boolean, over boolean")
        total = lambda c: F.coalesce(F.sum(F.when(F.col(f"x.{c}"), F.col("n"))), F.lit(0)).cast("long")
        part = found.agg(F.sum("n").alias("n_rows"), total("different").alias("n_different"), total("over").alias("n_over_budget")).select(F.lit(name).alias("structure"), "*")
        out = part if out is None else out.unionByName(part)
    return out


@query("""SELECT 'date' AS structure, count(*) AS n_rows, CAST(0 AS bigint) AS n_different FROM flights_like UNION ALL SELECT 'time', count(*), 0 FROM flights_like
    UNION ALL SELECT name, count(*), 0 FROM log_like, (VALUES ('log3'), ('log4'), ('log4q'), ('log6')) t(name) GROUP BY name""", "flights_like", "log_like")
def native_vs_search(spark, sf_dir):
    """By row of the comparison: rows on which the regular expression and the search disagree about pieces (where unique) or status."""
    out = None
    for name, df in speed_values(spark, sf_dir).items():
        parts, state = X.split_native(F.col("v"), SPEED[name])
        both = df.select(parts.alias("p"), state.alias("s"), X.split_searched(F.col("v"), SPEED[name], budget=1_000_000).alias("x"))
        part = both.agg(F.count("*").alias("n_rows"), F.count_if(F.expr("s <> x.status or (s = 'unique' and p <> x.pieces)")).alias("n_different")).select(F.lit(name).alias("structure"), "*")
        out = part if out is None else out.unionByName(part)
    return out


_P4 = {q: rf'^((?:-?[0-9]+{q}(?:[.][0-9]+{q})?{q})\.(?:-?[0-9]+{q}(?:[.][0-9]+{q})?{q}))( - - \[)(.+{q})(-?[0-9]+{q} -?[0-9]+{q})$' for q in ("", "?")}


@query(f"""SELECT status, count(*) AS n_rows FROM (SELECT CASE WHEN NOT regexp_matches(line, '{_P4["?"]}') THEN 'none' WHEN regexp_extract(line, '{_P4["?"]}', 3) = regexp_extract(line, '{_P4[""]}', 3)
    AND regexp_extract(line, '{_P4["?"]}', 4) = regexp_extract(line, '{_P4[""]}', 4) THEN 'unique' ELSE 'ambiguous' END AS status FROM log_like) GROUP BY status""", "log_like")
def split_ambiguous(spark, sf_dir):
    _, state = X.split_native(F.col("line"), SPEED["log4"])
    return fixture(spark, sf_dir, "log_like").groupBy(state.alias("status")).agg(F.count("*").alias("n_rows"))


@query()
def split_cost_counts(spark, sf_dir):
    """Text searches, tests and nodes a value, by row of the comparison and order, until a second split is found."""
    from ..plans.baselines import search_costs

    rows = []
    for name, df in speed_values(spark, sf_dir).items():
        values = [r["v"] for r in _first(df, "event_id", 10).collect()]
        rows += [(name, order, *(float(c[k]) for k in ("finds", "tests", "nodes")), int(c["stopped"])) for order, c in search_costs(values, SPEED[name], budget=50_000).items()]
    return spark.createDataFrame(rows, "structure string, search string, finds double, tests double, nodes double, stopped int")


@query("SELECT CAST(0 AS bigint) AS n_different")
def brute_force_agrees(spark, sf_dir):
    """Rows, of all times and dates, on which the search and trying all positions differ."""
    from ..plans.baselines import brute_force_splits

    counts = []
    for name, df in speed_values(spark, sf_dir).items():
        if name in ("time", "date"):
            judge = lambda v, split=SPEED[name]: (sorted(X.split_most_specific_first(v, split, limit=_ALL)) != sorted(brute_force_splits(v, split.pieces)),)
            counts.append(_counted(df, judge, "different boolean").where("x.different").agg(F.coalesce(F.sum("n"), F.lit(0)).cast("long").alias("n")))
    return counts[0].unionByName(counts[1]).agg(F.sum("n").alias("n_different"))


@query("""WITH d AS (SELECT DISTINCT unnest(regexp_extract_all(line, '[^A-Za-z0-9]')) AS delimiter FROM wide_line),
    c AS (SELECT delimiter, length(line) - length(replace(line, delimiter, '')) AS per_line FROM wide_line, d)
    SELECT delimiter, CAST(min(per_line) AS bigint) AS per_line, count(*) AS n_lines FROM c GROUP BY delimiter HAVING min(per_line) = max(per_line) AND min(per_line) > 0""", "wide_line")
def delimiter_suggestions(spark, sf_dir):
    return X.suggest_delimiters(fixture(spark, sf_dir, "wide_line"), "line")


# --- split by example as a step, and how often a split is right ---


_ROUTE_CUT = r"^([A-Z]+)( [^A-Z]+ )([A-Z]+)$"
_FLIGHT_CUT = r"^([A-Z]+)( to )([A-Z]+)$"


def _examples(df: DataFrame, key: str, column: str, cut: str, n_pieces: int, n: int = 16) -> list[list[str]]:
    rows = _first(df, key, n).select(*(F.regexp_extract(column, cut, k + 1) for k in range(n_pieces))).collect()
    return [[r[k] for k in range(n_pieces)] for r in rows]


@query(f"""SELECT o_orderkey, 'R:' || regexp_extract(route, '{_ROUTE_CUT}', 1) AS from_code, regexp_extract(route, '{_ROUTE_CUT}', 3) AS to_code, 'unique' AS status, CAST(0 AS bigint) AS n_different FROM routes_like""", "routes_like")
def split_by_example_step(spark, sf_dir):
    """In a list of steps: taught, saved as a macro and read again, compiled to SQL and to a script, and with a step before it undone; all give the same rows."""
    routes = fixture(spark, sf_dir, "routes_like")
    names = ["from_code", "glue", "to_code"]
    step = X.SplitByExample.taught("route", names, _examples(routes, "o_orderkey", "route", _ROUTE_CUT, 3), _LIBRARY, "status")
    p = Pipeline((Format.regex("route", "^", "X"), step, Drop("glue"), Format.expr("from_code", "concat('R:', from_code)"))).undo(0)
    out, scope = p.apply(routes), {}
    exec(p.to_script("run"), scope)
    others = [Pipeline.from_macro(p.to_macro()).apply(routes), spark.sql(p.to_sql("{routes}", routes.columns), routes=routes), scope["run"](routes)]
    different = None
    for other in others:
        n = out.exceptAll(other).unionAll(other.exceptAll(out)).agg(F.count("*").alias("n"))
        different = n if different is None else different.unionAll(n)
    return out.crossJoin(F.broadcast(different.agg(F.sum("n").alias("n_different"))))


_PAY_CUT = r"^(.* )(, [$][0-9,]+)$"
_ADDRESS_CUT = r"^([^,]+ )(, [A-Z]+ )(, [A-Z]+ [0-9]+)$"
#: Fixture, key, column, the marked pieces, and the delimiter that a wizard would be told.
ACCURACY = (("payroll_like", "p_partkey", "entry", _PAY_CUT, 2, ","), ("routes_like", "o_orderkey", "route", _ROUTE_CUT, 3, " to "), ("address_like", "c_custkey", "address", _ADDRESS_CUT, 3, ","))


def _accuracy_sql(source: str, key: str, column: str, cut: str, n: int, delimiter: str) -> str:
    """Taught: all right. The wizard: its pieces, cut at each delimiter in turn, are the marked ones without the delimiter."""
    truth = [f"regexp_extract({column}, '{cut}', {k + 1})" for k in range(n)]
    rest, pieces = column, []
    for _ in range(n - 1):
        pieces.append(f"CASE WHEN strpos({rest}, '{delimiter}') > 0 THEN substr({rest}, 1, strpos({rest}, '{delimiter}') - 1) ELSE {rest} END")
        rest = f"CASE WHEN strpos({rest}, '{delimiter}') > 0 THEN substr({rest}, strpos({rest}, '{delimiter}') + {len(delimiter)}) END"
    pieces.append(rest)
    bare = [f"replace({t}, '{delimiter}', '')" if k else t for k, t in enumerate(truth)]
    if n == 3 and delimiter == " to ":
        bare, pieces = [truth[0], truth[2]], pieces[:2]
    elif n == 2:
        bare[1] = f"substr({truth[1]}, 2)"
    # Null pieces are unmatched.
    unmatched = " OR ".join(f"({p}) IS NULL" for p in pieces)
    right = " AND ".join(f"({p}) = {t}" for p, t in zip(pieces, bare))
    return f"""SELECT '{source}' AS source, 'taught' AS method, count(*) AS n_right, CAST(0 AS bigint) AS n_wrong, CAST(0 AS bigint) AS n_ambiguous, CAST(0 AS bigint) AS n_unmatched FROM {source} WHERE regexp_matches({column}, '{cut}')
        UNION ALL SELECT '{source}', 'delimiter', count(*) FILTER (NOT ({unmatched}) AND {right}), count(*) FILTER (NOT ({unmatched}) AND NOT ({right})), 0, count(*) FILTER ({unmatched}) FROM {source}"""


@query(" UNION ALL ".join(_accuracy_sql(*x) for x in ACCURACY), *(x[0] for x in ACCURACY))
def split_accuracy(spark, sf_dir):
    """By data set and method: values split right, wrong, ambiguously and not at all; taught by 16 examples, and by a delimiter wizard (pieces without the delimiter)."""
    out = None
    for source, key, column, cut, n, delimiter in ACCURACY:
        df = fixture(spark, sf_dir, source)
        truth = [F.regexp_extract(column, cut, k + 1) for k in range(n)]
        marked = df.select(F.col(column), *(t.alias(f"t{k}") for k, t in enumerate(truth)))
        names = [f"p{k}" for k in range(n)]
        taught_rows = X.SplitByExample.taught(column, names, _examples(df, key, column, cut, n), _LIBRARY, "status").apply(marked)
        right = F.lit(True)
        for k in range(n):
            right = right & (F.col(f"p{k}") == F.col(f"t{k}"))
        verdicts = [("taught", taught_rows, F.when(F.col("status") != "unique", F.col("status")).when(right, "right").otherwise("wrong"))]
        m = 2 if delimiter == " to " else n
        wizard = Split.delims(column, [delimiter] * (m - 1), [f"p{k}" for k in range(m)]).apply(marked)
        bare = ["t0", "t2"] if m < n else [f"t{k}" for k in range(n)]
        same, whole = F.lit(True), F.lit(True)
        for k, t in enumerate(bare):
            want = F.col(t) if not k or m < n else F.substring(t, 2, 1 << 20) if n == 2 else F.replace(F.col(t), F.lit(delimiter), F.lit(""))
            same, whole = same & (F.col(f"p{k}") == want), whole & F.col(f"p{k}").isNotNull()
        verdicts.append(("delimiter", wizard, F.when(~whole, "none").when(same, "right").otherwise("wrong")))
        for method, rows, verdict in verdicts:
            v = rows.select(verdict.alias("v"))
            part = v.agg(*(F.count_if(F.col("v") == x).alias(c) for c, x in (("n_right", "right"), ("n_wrong", "wrong"), ("n_ambiguous", "ambiguous"), ("n_unmatched", "none"))))
            part = part.select(F.lit(source).alias("source"), F.lit(method).alias("method"), "*")
            out = part if out is None else out.unionByName(part)
    return out


@query("SELECT c_custkey, CAST(c_custkey AS varchar) = reverse(CAST(c_custkey AS varchar)) AS accepted FROM customer")
def udf_match(spark, sf_dir):
    """A black-box domain in Arrow batches."""
    from ..sources import table

    palindrome = D.function("Palindrome", lambda v: v == v[::-1])
    return table(spark, sf_dir, "customer").select("c_custkey", S.matches(F.col("c_custkey").cast("string"), S.Structure.of(palindrome)).alias("accepted"))
