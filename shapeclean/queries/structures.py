"""Enumeration, description length, choice and parameters."""

from __future__ import annotations

import math

from pyspark.sql import Column, DataFrame
from pyspark.sql import functions as F

from ..functions import domains as D
from ..functions.text import shape_profile, to_text
from ..operators import structure as S
from ..plans.baselines import cross_column_precision as cross_precision
from ..plans.baselines import literal_versus_domains, ranked, sample_sweep
from ..sources import fixture, table
from .base import query

_BITS = math.log2(D.ALPHABET)
DATE3 = S.Structure.of(D.INTEGER, D.PUNCTUATION, D.INTEGER, D.PUNCTUATION, D.INTEGER)
DATE_PARTS = S.Structure((S.Slot(D.INTEGER), S.Slot(D.PUNCTUATION, const="/"), S.Slot(D.INTEGER), S.Slot(D.PUNCTUATION, const="/"), S.Slot(D.INTEGER)))
TIME3 = S.Structure((S.Slot(D.INTEGER), S.Slot(D.PUNCTUATION, const=":"), S.Slot(D.INTEGER)))
BRAND = S.Structure((S.Slot(D.CAP_WORD), S.Slot(D.PUNCTUATION, const="#"), S.Slot(D.INTEGER)))
PRIORITY = S.Structure((S.Slot(D.INTEGER), S.Slot(D.PUNCTUATION, const="-"), S.Slot(D.ALL_CAPS)))
ANY1 = S.Structure.of(D.ANY)


def column_description_length(df: DataFrame, column: str, structure: S.Structure, library_size: int, max_length: int = 64) -> DataFrame:
    """The direct form over all rows in one aggregate: a row of theory, recall_bits, length_bits, precision_bits, total, recall, n.

    For structures that one regular expression can parse; a value's parse is the one with the shortest early pieces.
    """
    value = to_text(df, column)
    parts = S.pieces(value, structure)
    open_slots = [k for k, s in enumerate(structure.slots) if s.const is None and s.length is None]
    bits = F.lit(0.0)
    for k, slot in enumerate(structure.slots):
        if slot.const is None:
            table_ = F.array(*(F.lit(slot.bits(n)) for n in range(1, max_length + 1)))
            bits = bits + F.get(table_, F.least(F.length(F.get(parts, k)), F.lit(max_length)) - 1)
    rows = df.where(value.isNotNull()).select(F.length(value).alias("len"), S.matches(value, structure).alias("fits"), F.when(S.matches(value, structure), bits).alias("bits"))
    agg = rows.agg(F.count("*").alias("n"), F.avg("len").alias("mean"), F.max("len").alias("longest"), F.avg(F.col("fits").cast("int")).alias("recall"), F.coalesce(F.sum("bits"), F.lit(0.0)).alias("bits"))
    theory = len(structure.slots) * math.log2(library_size)
    terms = agg.select(
        F.lit(theory).alias("theory"), ((1 - F.col("recall")) * F.col("mean") * _BITS).alias("recall_bits"), (F.col("recall") * len(open_slots) * F.log2("longest")).alias("length_bits"),
        (F.col("bits") / F.col("n")).alias("precision_bits"), "recall", "n",
    )
    rounded = [F.round(c, 6).alias(c) for c in ("theory", "recall_bits", "length_bits", "precision_bits", "recall")]
    total = F.round(F.col("theory") + F.col("recall_bits") + F.col("length_bits") + F.col("precision_bits"), 6).alias("total")
    return terms.select(*rounded, total, "n")


def column_parameters(df: DataFrame, column: str, structure: S.Structure) -> DataFrame:
    """(slot, n, const, length, mean, stddev) over all rows that parse, in one aggregate: what a slot's pieces have in common, else null."""
    parts = df.select(S.pieces(to_text(df, column), structure).alias("p")).where("p is not null")
    each = parts.select(F.posexplode("p").alias("slot", "piece"))
    number = F.expr("try_cast(piece as double)")
    agg = each.groupBy("slot").agg(F.count("*").alias("n"), F.min("piece").alias("low"), F.max("piece").alias("high"), F.min(F.length("piece")).alias("a"), F.max(F.length("piece")).alias("b"), F.avg(number).alias("mean"), F.stddev_samp(number).alias("stddev"))
    return agg.select(F.col("slot").cast("long"), "n", F.expr("if(low = high, low, null)").alias("const"), F.expr("cast(if(a = b, a, null) as bigint)").alias("length"), F.round("mean", 4).alias("mean"), F.round("stddev", 4).alias("stddev"))


# --- samples and shapes ---


@query("""SELECT 'customer' AS source, c_name AS value FROM (SELECT * FROM customer ORDER BY md5(CAST(c_custkey AS varchar)), CAST(c_custkey AS varchar) LIMIT 100)
    UNION ALL SELECT 'orders', o_orderpriority FROM (SELECT * FROM orders ORDER BY md5(CAST(o_orderkey AS varchar)), CAST(o_orderkey AS varchar) LIMIT 100)""")
def sample_columns(spark, sf_dir):
    parts = [S.sample_rows(table(spark, sf_dir, t), [c], k).select(F.lit(t).alias("source"), F.col(c).alias("value")) for t, c, k in (("customer", "c_name", "c_custkey"), ("orders", "o_orderpriority", "o_orderkey"))]
    return parts[0].unionByName(parts[1])


def _shape_sql(value: str) -> str:
    for k, run in enumerate(("[A-Z]", "[a-z]", "[0-9]")):
        value = f"regexp_replace(regexp_replace({value}, '{run}{run}+', chr({1 + 2 * k}), 'g'), '{run}', chr({2 + 2 * k}), 'g')"
    for k, sign in enumerate("Aa9"):
        value = f"replace(replace({value}, chr({1 + 2 * k}), '{sign}+'), chr({2 + 2 * k}), '{sign}')"
    return value


def _shapes(name: str, source: str, column: str) -> None:
    oracle = f"SELECT {_shape_sql(column)} AS shape, count(*) AS n, min({column}) AS example FROM {source} GROUP BY 1"

    def run(spark, sf_dir):
        return shape_profile(table(spark, sf_dir, source), column)

    run.__name__ = name
    query(oracle)(run)


for _name, _source, _column in (("shape_profile_brand", "part", "p_brand"), ("shape_profile_props", "events", "props"), ("shape_profile_url", "pages", "url"), ("shape_profile_priority", "orders", "o_orderpriority")):
    _shapes(_name, _source, _column)


# --- enumeration and choice over the demonstration columns ---


def columns_of(spark, sf_dir) -> dict[str, list[str]]:
    """The demonstration columns: 100 sampled values each."""
    flights = S.sample_rows(fixture(spark, sf_dir, "flights_like"), ["delay", "carrier", "source", "flight_date", "day", "dept_sch"], "flight_id").collect()
    log = fixture(spark, sf_dir, "log_like").select("event_id", F.regexp_extract("line", "^([^ ]+) ", 1).alias("host"), F.regexp_extract("line", '("[A-Z]+ )', 1).alias("verb"), F.regexp_extract("line", "(/[^ ]+[.]html)", 1).alias("path"))
    log = S.sample_rows(log, ["host", "verb", "path"], "event_id").collect()
    const = S.sample_rows(fixture(spark, sf_dir, "constants_like"), ["proto", "version"], "event_id").collect()
    out = {c: [r[c] for r in rows] for rows in (flights, log, const) for c in rows[0].__fields__}
    out["dest_code"] = [v[:3] for v in out["source"]]
    return out


def library(words: list[str] | None = None) -> D.DomainLibrary:
    known = D.DomainLibrary.default()
    return known.with_domain(D.members("DictWord", words, ignore_case=True)) if words else known


def _frame(spark, rows, ddl):
    return spark.createDataFrame(rows, ddl)


@query("""SELECT * FROM (VALUES ('day', 5), ('delay', 5), ('dept_sch', 5), ('flight_date', 9), ('proto', 4), ('version', 6)) t(name, n)""")
def enum_counts(spark, sf_dir):
    found = columns_of(spark, sf_dir)
    return _frame(spark, [(c, len(S.candidate_structures(found[c], library()))) for c in ("delay", "flight_date", "day", "dept_sch", "proto", "version")], "name string, n int")


@query("""SELECT * FROM (VALUES ('delay', 'Integer'), ('source', 'AllCapsWord'), ('flight_date', 'Integer Punctuation Integer Punctuation Integer'), ('day', 'CapWord'), ('dept_sch', 'Integer Punctuation Integer'),
    ('host', 'Double Punctuation Double'), ('path', 'Any'), ('proto', 'AllCapsWord'), ('version', 'Punctuation Double'), ('carrier', 'DictWord'), ('verb', 'Punctuation DictWord Punctuation')) t(name, structure)""")
def infer_structures(spark, sf_dir):
    found = columns_of(spark, sf_dir)
    # The carriers' dictionary lacks one of them.
    words = {"verb": ["get", "head", "post"], "carrier": sorted(set(found["carrier"]) - {min(set(found["carrier"]))})}
    rows = [(c, " ".join(S.infer_from_values(found[c], library(words.get(c))).structure.names)) for c in ("delay", "source", "flight_date", "day", "dept_sch", "host", "path", "proto", "version", "carrier", "verb")]
    return _frame(spark, rows, "name string, structure string")


@query("SELECT 'ShortInt Punctuation ShortInt Punctuation ShortInt Punctuation ShortInt' AS structure")
def infer_structures_shortint(spark, sf_dir):
    """Four octets once a small integer takes the decimals' place."""
    values = columns_of(spark, sf_dir)["host"]
    found = S.infer_from_values(values, library().without("Double", "Integer", "Money").with_domain(D.SHORT_INT), min_recall=0.9)
    return _frame(spark, [(" ".join(found.structure.names),)], "structure string")


@query("""WITH v AS (SELECT length(strftime(o_orderdate, '%b')) AS a, length(strftime(o_orderdate, '%-d')) AS b, length(strftime(o_orderdate, '%Y')) AS c FROM orders)
    SELECT m AS library_size, round(3 * log2(m) + 3 * log2(greatest(a, b, c)) + a * log2(52) + b * log2(10) + c * log2(10), 6) AS bits, count(*) AS n FROM v, (VALUES (5), (10), (20)) t(m) GROUP BY 1, 2""")
def dl_paper_example(spark, sf_dir):
    """The worked example's bits of each order's date as month, day and year, by library size; with a day of two digits its lengths are those of the example."""
    parts = table(spark, sf_dir, "orders").select(*(F.date_format("o_orderdate", x).alias(x) for x in ("MMM", "d", "yyyy")))
    bits = F.array(*(F.struct(F.lit(m).alias("library_size"), F.round(S.worked_bits(m, [F.col(c) for c in parts.columns], (52, 10, 10)), 6).alias("bits")) for m in (5, 10, 20)))
    return parts.select(F.explode(bits).alias("x")).groupBy("x.library_size", "x.bits").agg(F.count("*").alias("n"))


def _int_bits(x: str) -> str:
    return f"log2(pow(10.0, length({x})) + CASE WHEN length({x}) > 1 THEN pow(10.0, length({x}) - 1) ELSE 0 END)"


def _terms(values: str, pattern: str, theory: float, n_open: int, bits: str) -> str:
    return f"""WITH v AS ({values}), m AS (SELECT length(x) AS len, regexp_matches(x, '{pattern}') AS fits, CASE WHEN regexp_matches(x, '{pattern}') THEN {bits} END AS bits FROM v),
        a AS (SELECT count(*) AS n, avg(len) AS mean, max(len) AS longest, avg(CASE WHEN fits THEN 1.0 ELSE 0.0 END) AS recall, coalesce(sum(bits), 0) AS bits FROM m),
        t AS (SELECT {theory!r}::double AS theory, (1 - recall) * mean * {_BITS!r} AS recall_bits, recall * {n_open} * log2(longest) AS length_bits, bits / n AS precision_bits, recall, n FROM a)
        SELECT round(theory, 6) AS theory, round(recall_bits, 6) AS recall_bits, round(length_bits, 6) AS length_bits, round(precision_bits, 6) AS precision_bits, round(recall, 6) AS recall,
            round(theory + recall_bits + length_bits + precision_bits, 6) AS total, n FROM t"""


_YMD = "SELECT strftime(o_orderdate, '%Y/%m/%d') AS x FROM orders"
_M = len(D.DomainLibrary.default())


@query(_terms(_YMD, "^-?[0-9]+/-?[0-9]+/-?[0-9]+$", 5 * math.log2(_M), 3, " + ".join(_int_bits(f"split_part(x, '/', {k})") for k in (1, 2, 3))))
def dl_terms_date(spark, sf_dir):
    orders = table(spark, sf_dir, "orders").select(F.date_format("o_orderdate", "yyyy/MM/dd").alias("d"))
    return column_description_length(orders, "d", DATE_PARTS, _M)


@query(_terms("SELECT p_brand AS x FROM part", "^[A-Z][a-z]*#-?[0-9]+$", 3 * math.log2(_M), 2, "length(split_part(x, '#', 1)) * log2(26) + " + _int_bits("split_part(x, '#', 2)")))
def dl_terms_brand(spark, sf_dir):
    return column_description_length(table(spark, sf_dir, "part"), "p_brand", BRAND, _M)


@query(_terms("SELECT p_brand AS x FROM part", "^.+$", math.log2(_M), 1, f"length(x) * {_BITS!r}"))
def dl_terms_any(spark, sf_dir):
    return column_description_length(table(spark, sf_dir, "part"), "p_brand", ANY1, _M)


@query("SELECT CAST(0 AS double) AS difference")
def dl_direct_vs_ratio(spark, sf_dir):
    values = S.sample_values(table(spark, sf_dir, "part"), "p_brand", "p_partkey")
    both = [S.description_length(BRAND, values, _M, form=f).total for f in ("direct", "ratio")]
    return _frame(spark, [(round(abs(both[0] - both[1]), 6),)], "difference double")


@query("""SELECT * FROM (VALUES ('any recall', 'DictWord'), ('recall 0.95', 'AllCapsWord')) t(threshold, structure)""")
def overfit_min_recall(spark, sf_dir):
    """A dictionary that lacks one segment is still the cheapest explanation, unless a recall is asked for."""
    values = columns_of(spark, sf_dir)["carrier"]
    known = library(sorted(set(values) - {min(set(values))}))
    rows = [(name, " ".join(S.infer_from_values(values, known, min_recall=r).structure.names)) for name, r in (("any recall", 0.0), ("recall 0.95", 0.95))]
    return _frame(spark, rows, "threshold string, structure string")


@query()
def overfit_ranking(spark, sf_dir):
    """Bits and recall of the candidates for the carriers, with the incomplete dictionary."""
    values = columns_of(spark, sf_dir)["carrier"]
    return _frame(spark, ranked(values, library(sorted(set(values) - {min(set(values))}))), "structure string, bits double, recall double")


@query()
def sample_size_sweep(spark, sf_dir):
    values = S.sample_values(table(spark, sf_dir, "part"), "p_brand", "p_partkey", 1000)
    return _frame(spark, sample_sweep(values, library()), "sample int, structure string")


def _param_sql(value: str, pattern: str, n: int, where: str = "") -> str:
    slots = " UNION ALL ".join(f"SELECT {k} AS slot, regexp_extract(x, '{pattern}', {k + 1}) AS piece FROM v WHERE regexp_matches(x, '{pattern}')" for k in range(n))
    return f"""WITH v AS ({value}), e AS ({slots}), a AS (SELECT slot, count(*) AS n, min(piece) AS low, max(piece) AS high, min(length(piece)) AS a, max(length(piece)) AS b, avg(TRY_CAST(piece AS double)) AS mean, stddev_samp(TRY_CAST(piece AS double)) AS stddev FROM e GROUP BY slot)
        SELECT CAST(slot AS bigint) AS slot, n, CASE WHEN low = high THEN low END AS const, CAST(CASE WHEN a = b THEN a END AS bigint) AS length, round(mean, 4) AS mean, round(stddev, 4) AS stddev FROM a"""


@query(_param_sql("SELECT dept_sch AS x FROM flights_like", "^(-?[0-9]+)(:)(-?[0-9]+)$", 3), "flights_like")
def parameterize_time(spark, sf_dir):
    return column_parameters(fixture(spark, sf_dir, "flights_like"), "dept_sch", TIME3)


@query(_param_sql("SELECT p_brand AS x FROM part", "^([A-Z][a-z]*)(#)(-?[0-9]+)$", 3))
def parameterize_brand(spark, sf_dir):
    return column_parameters(table(spark, sf_dir, "part"), "p_brand", BRAND)


@query(_param_sql("SELECT flight_date AS x FROM flights_like", "^(-?[0-9]+)(/)(-?[0-9]+)(/)(-?[0-9]+)$", 5), "flights_like")
def parameterize_year(spark, sf_dir):
    return column_parameters(fixture(spark, sf_dir, "flights_like"), "flight_date", DATE_PARTS)


_PATTERNS = {"date": "^-?[0-9]+/-?[0-9]+/-?[0-9]+$", "time": "^-?[0-9]+:-?[0-9]+$", "word": "^[A-Z]+$"}
_CROSS = ("delay", "source", "flight_date", "dept_sch", "carrier")


@query(" UNION ALL ".join(f"SELECT '{s}' AS structure, '{c}' AS \"column\", count({c}) AS n, CAST(sum(CASE WHEN regexp_matches({c}, '{p}') THEN 1 ELSE 0 END) AS bigint) AS matched FROM flights_like" for s, p in _PATTERNS.items() for c in _CROSS), "flights_like")
def cross_column_precision(spark, sf_dir):
    return cross_precision(fixture(spark, sf_dir, "flights_like"), _CROSS, {"date": DATE_PARTS, "time": TIME3, "word": S.Structure.of(D.ALL_CAPS)})


_SAMPLE = "SELECT o_orderpriority AS v, md5(CAST(o_orderkey AS varchar)) AS h, CAST(o_orderkey AS varchar) AS k FROM orders ORDER BY 2, 3 LIMIT 100"


@query(f"""WITH s AS ({_SAMPLE}), f AS (SELECT v FROM s ORDER BY h, k LIMIT 1), a AS (SELECT avg(length(s.v)) AS mean, max(length(s.v)) AS longest, avg(CASE WHEN s.v = f.v THEN 1.0 ELSE 0.0 END) AS r, any_value(length(f.v)) AS l FROM s, f)
    SELECT 'literal' AS structure, round(7 * l + (1 - r) * mean * 7 + r * l * log2(longest), 6) AS bits FROM a UNION ALL SELECT 'free', round(7 + log2(longest) + 7 * mean, 6) FROM a""")
def literal_versus_free(spark, sf_dir):
    """Without domains, a literal string as the structure is no better than free text, but where nearly all values equal it."""
    values = S.sample_values(table(spark, sf_dir, "orders"), "o_orderpriority", "o_orderkey")
    return _frame(spark, [(k, round(v, 6)) for k, v in literal_versus_domains(values).items()], "structure string, bits double")


@query("""SELECT 'Url' AS domain, count(*) AS n, count(*) FILTER (regexp_matches(url, '^https?://[^ \t\n]+$')) AS n_members FROM pages
    UNION ALL SELECT 'Date', count(*), count(*) FILTER (regexp_matches(flight_date, '^[0-9]{4}/[0-9]{2}/[0-9]{2}$') AND TRY_STRPTIME(flight_date, '%Y/%m/%d') IS NOT NULL) FROM flights_like
    UNION ALL SELECT 'Time', count(*), count(*) FILTER (flight_id % 307 <> 11) FROM flights_like
    UNION ALL SELECT 'Identifier', count(*), count(*) FILTER (regexp_matches(event_type, '^[A-Za-z_][A-Za-z0-9_]*$')) FROM events
    UNION ALL SELECT 'Integer(len<=3)', count(*), count(*) FILTER (regexp_matches(delay, '^[0-9]{1,3}$')) FROM flights_like""", "flights_like")
def domain_members(spark, sf_dir):
    """Values of a column that a built-in domain accepts; a date's check runs in Arrow batches."""
    flights = fixture(spark, sf_dir, "flights_like")
    pairs = ((D.URL, table(spark, sf_dir, "pages"), "url"), (D.DATE, flights, "flight_date"), (D.TIME, flights, "dept_sch"), (D.IDENTIFIER, table(spark, sf_dir, "events"), "event_type"), (D.integer_up_to(3), flights, "delay"))
    out = None
    for domain, df, column in pairs:
        marked = df.select(S.matches(F.col(column), S.Structure.of(domain)).alias("m"))
        part = marked.agg(F.lit(domain.name).alias("domain"), F.count("*").alias("n"), F.count_if("m").alias("n_members"))
        out = part if out is None else out.unionByName(part)
    return out


# --- parses ---


def _parse_sql(key: str, value: str, source: str, lazy: str, greedy: str, n: int) -> str:
    p = lambda k, r: f"regexp_extract(x, '{r}', {k})"
    same = " AND ".join(f"{p(k, lazy)} = {p(k, greedy)}" for k in range(1, n))
    joined = " || '~' || ".join(p(k, lazy) for k in range(1, n + 1))
    return f"SELECT k AS row_key, CASE WHEN regexp_matches(x, '{lazy}') THEN {joined} END AS parts, CASE WHEN NOT regexp_matches(x, '{lazy}') THEN 'none' WHEN {same} THEN 'unique' ELSE 'ambiguous' END AS status FROM (SELECT {key} AS k, {value} AS x FROM {source})"


def _parsed(df: DataFrame, key: str, value: Column, structure: S.Structure) -> DataFrame:
    rows = df.select(F.col(key).alias("row_key"), value.alias("x"))
    return S.parse_column(rows, "x", structure).select("row_key", F.array_join("parts", "~").alias("parts"), "status")


@query(_parse_sql("o_orderkey", "strftime(o_orderdate, '%Y/%m/%d')", "orders", "^(-?[0-9]+?)(/)(-?[0-9]+?)(/)(-?[0-9]+?)$", "^(-?[0-9]+)(/)(-?[0-9]+)(/)(-?[0-9]+)$", 5))
def parse_date(spark, sf_dir):
    return _parsed(table(spark, sf_dir, "orders"), "o_orderkey", F.date_format("o_orderdate", "yyyy/MM/dd"), DATE_PARTS)


@query(_parse_sql("flight_id", "dept_sch", "flights_like", "^(-?[0-9]+?)(:)(-?[0-9]+?)$", "^(-?[0-9]+)(:)(-?[0-9]+)$", 3), "flights_like")
def parse_time(spark, sf_dir):
    return _parsed(fixture(spark, sf_dir, "flights_like"), "flight_id", F.col("dept_sch"), TIME3)


@query(_parse_sql("p_partkey", "p_brand", "part", "^([A-Z][a-z]*?)(#)(-?[0-9]+?)$", "^([A-Z][a-z]*)(#)(-?[0-9]+)$", 3))
def parse_brand(spark, sf_dir):
    return _parsed(table(spark, sf_dir, "part"), "p_partkey", F.col("p_brand"), BRAND)


@query(_parse_sql("o_orderkey", "o_orderpriority", "orders", "^(-?[0-9]+?)(-)([A-Z]+?)$", "^(-?[0-9]+)(-)([A-Z]+)$", 3))
def parse_priority(spark, sf_dir):
    return _parsed(table(spark, sf_dir, "orders"), "o_orderkey", F.col("o_orderpriority"), PRIORITY)


@query(_terms("SELECT p_brand AS x FROM part", "^[A-Z][a-z]*[^A-Za-z0-9]+-?[0-9]+$", 3 * math.log2(_M), 3, f"length(regexp_extract(x, '^[A-Z][a-z]*')) * log2(26) + length(regexp_extract(x, '^[A-Z][a-z]*([^A-Za-z0-9]+)', 1)) * log2(66) + " + _int_bits("regexp_extract(x, '(-?[0-9]+)$', 1)")).replace("SELECT round(theory, 6) AS theory, round(recall_bits, 6) AS recall_bits, round(length_bits, 6) AS length_bits, round(precision_bits, 6) AS precision_bits, round(recall, 6) AS recall,", "SELECT 'CapWord Punctuation Integer' AS structure, recall,").replace("AS total, n FROM t", "AS bits, n FROM t"))
def infer_from_all_shapes(spark, sf_dir):
    """The scale path: an example of each shape, weighted by all rows."""
    found = S.infer_from_shapes(table(spark, sf_dir, "part"), "p_brand", library())
    return _frame(spark, [(" ".join(found.structure.names), round(found.score.total, 6), found.score.recall, found.score.n)], "structure string, bits double, recall double, n long")
