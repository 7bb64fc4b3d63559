"""Discrepancies, audits, lineage and the measures over them."""

from __future__ import annotations

from pyspark.sql import DataFrame, SparkSession
from pyspark.sql import functions as F

from ..functions import domains as D
from ..operators import detect
from ..operators import structure as S
from ..operators.detect import Check
from ..operators.transforms import Format, Split
from ..plans.baselines import character_class_library
from ..plans.pipeline import Pipeline, loop
from ..sources import fixture, table
from .base import query
from .structures import DATE_PARTS, PRIORITY, TIME3
from .transforms import ROUTE_STEPS

#: Names that are written into an expression.
MAX_NAMES = 10_000
CODES = ("AFR", "AME", "ASI", "EUR", "MID")
IP = S.Structure((S.Slot(D.DOUBLE), S.Slot(D.PUNCTUATION, const="."), S.Slot(D.DOUBLE)))
CODE = S.Structure((S.Slot(D.ALL_CAPS, length=3),))
CLOCK = S.Structure.of(D.TIME)


def flight_checks(df: DataFrame) -> list[Check]:
    """Row-local checks of the flight sheet's columns that are there."""
    checks = []
    for column in ("source", "from_code", "to_code"):
        if column in df.columns:
            checks.append(Check("structure", column, ~S.matches(F.col(column), CODE)))
            checks.append(Check("member", column, S.matches(F.col(column), CODE) & ~F.col(column).isin(*CODES)))
    if "dept_sch" in df.columns:
        checks.append(Check("time", "dept_sch", S.matches(F.col("dept_sch"), TIME3) & ~S.matches(F.col("dept_sch"), CLOCK)))
    if "year" in df.columns:
        checks.append(Check("digits", "year", F.length("year") != 4))
    return checks


def flagship(spark: SparkSession, sf_dir: str) -> DataFrame:
    """Infers the sheet's structures from 100 rows, lowers them to expressions, and lists what doesn't parse, with the years beyond two deviations."""
    flights = fixture(spark, sf_dir, "flights_like")
    found = S.infer_all(flights, ["source", "flight_date", "day", "dept_sch"], D.DomainLibrary.default(), "flight_id")
    checks = [Check("structure", c, ~S.matches(F.col(c), x.structure)) for c, x in found.items() if c != "flight_date"]
    bare = S.Structure.of(*(s.domain for s in found["flight_date"].structure.slots))
    year = detect.slot(flights, "flight_date", bare, 0).cast("double")
    mean, deviation = flights.agg(F.avg(year), F.stddev_samp(year)).first()
    # The statistics are two numbers, so that all checks are one scan.
    far = F.abs(year - F.lit(mean)) > detect.SIGMAS * F.lit(deviation)
    return detect.audit(flights, "flight_id", [*checks, Check("sigma", "flight_date", far)])


@query("""SELECT flight_id AS row_key, 'source' AS "column", 'structure' AS kind, source AS value FROM flights_like WHERE NOT regexp_matches(source, '^[A-Z]{3}$')
    UNION ALL SELECT flight_id, 'flight_date', 'sigma', flight_date FROM (SELECT *, CAST(split_part(flight_date, '/', 1) AS double) AS y FROM flights_like), (SELECT avg(CAST(split_part(flight_date, '/', 1) AS double)) AS m, stddev_samp(CAST(split_part(flight_date, '/', 1) AS double)) AS s FROM flights_like)
    WHERE abs(y - m) > 2 * s""", "flights_like")
def flight_audit_flagship(spark, sf_dir):
    return flagship(spark, sf_dir)


@query("SELECT flight_id, source FROM flights_like WHERE NOT regexp_matches(source, '^[A-Z]{3}$')", "flights_like")
def anomalies_structural_route(spark, sf_dir):
    return detect.structural_anomalies(fixture(spark, sf_dir, "flights_like"), "source", CODE).select("flight_id", "source")


@query("SELECT o_orderkey, o_orderpriority FROM orders WHERE NOT regexp_matches(o_orderpriority, '^-?[0-9]+-[A-Z]+$')")
def anomalies_structural_priority(spark, sf_dir):
    return detect.structural_anomalies(table(spark, sf_dir, "orders"), "o_orderpriority", PRIORITY).select("o_orderkey", "o_orderpriority")


@query("SELECT event_id, regexp_extract(line, '^([^ ]+) ', 1) AS host FROM log_like WHERE event_id % 97 = 5", "log_like")
def anomalies_structural_ip(spark, sf_dir):
    log = fixture(spark, sf_dir, "log_like").select("event_id", F.regexp_extract("line", "^([^ ]+) ", 1).alias("host"))
    return detect.structural_anomalies(log, "host", IP)


_SIGMA = "SELECT event_id, round(value, 6) AS value, round(1 - (s * s) / ((value - m) * (value - m)), 6) AS score FROM events, (SELECT avg(value) AS m, stddev_samp(value) AS s FROM events) WHERE abs(value - m) > 2 * s"


@query(_SIGMA)
def anomalies_sigma_value(spark, sf_dir):
    found = detect.sigma_anomalies(table(spark, sf_dir, "events").drop("props").withColumnRenamed("value", "v"), F.col("v"))
    return found.select("event_id", F.round("v", 6).alias("value"), F.round("score", 6).alias("score"))


@query("""SELECT e.event_type, count(*) AS n FROM events e JOIN (SELECT event_type, avg(value) AS m, stddev_samp(value) AS s FROM events GROUP BY event_type) t ON e.event_type = t.event_type
    WHERE abs(value - m) > 2 * s GROUP BY e.event_type""")
def anomalies_sigma_value_by_type(spark, sf_dir):
    events = table(spark, sf_dir, "events").withColumnRenamed("value", "v")
    return detect.sigma_anomalies(events, F.col("v"), by=["event_type"]).groupBy("event_type").agg(F.count("*").alias("n"))


@query("""SELECT flight_id, flight_date FROM (SELECT *, CAST(split_part(flight_date, '/', 1) AS double) AS y FROM flights_like), (SELECT avg(CAST(split_part(flight_date, '/', 1) AS double)) AS m, stddev_samp(CAST(split_part(flight_date, '/', 1) AS double)) AS s FROM flights_like)
    WHERE abs(y - m) > 2 * s""", "flights_like")
def anomalies_sigma_year(spark, sf_dir):
    flights = fixture(spark, sf_dir, "flights_like")
    return detect.sigma_anomalies(flights, detect.slot(flights, "flight_date", DATE_PARTS, 0)).select("flight_id", "flight_date")


@query("SELECT round(avg(y), 2) AS mean, round(stddev_samp(y), 2) AS stddev FROM (SELECT CAST(split_part(flight_date, '/', 1) AS double) AS y FROM flights_like)", "flights_like")
def year_statistics(spark, sf_dir):
    flights = fixture(spark, sf_dir, "flights_like")
    year = detect.slot(flights, "flight_date", DATE_PARTS, 0).cast("double")
    return flights.agg(F.round(F.avg(year), 2).alias("mean"), F.round(F.stddev_samp(year), 2).alias("stddev"))


@query("SELECT o_orderkey, sentence FROM travel_like WHERE o_orderkey % 53 = 0", "travel_like")
def anomalies_member_region(spark, sf_dir):
    travel = fixture(spark, sf_dir, "travel_like")
    codes = table(spark, sf_dir, "region").select(F.upper(F.substring("r_name", 1, 3)).alias("code"))
    return detect.membership_anomalies(travel, F.regexp_extract("sentence", ", ([A-Z]{3}) to", 1), codes)


@query("""WITH w AS (SELECT unnest(string_split(p_name, ' ')) AS w FROM part), first AS (SELECT min(w) AS w FROM w)
    SELECT p_partkey, full_name FROM names_like, first WHERE list_contains(regexp_split_to_array(full_name, ',? '), w)""", "names_like")
def anomalies_person_names(spark, sf_dir):
    """A list of names that lacks one: the names with it don't parse, in either order of first and last."""
    words = table(spark, sf_dir, "part").select(F.explode(F.split("p_name", " ")).alias("w"))
    known = [r["w"] for r in words.distinct().orderBy("w").limit(MAX_NAMES + 1).collect()][1:]  # a dictionary of the data set
    name = D.members("PersonName", known)
    full = S.Structure.of(name, D.PUNCTUATION, name)
    return detect.structural_anomalies(fixture(spark, sf_dir, "names_like"), "full_name", full).select("p_partkey", "full_name")


@query("SELECT flight_id, dept_sch FROM flights_like WHERE flight_id % 307 = 11", "flights_like")
def anomalies_time_validity(spark, sf_dir):
    return detect.structural_anomalies(fixture(spark, sf_dir, "flights_like"), "dept_sch", CLOCK).select("flight_id", "dept_sch")


_DUP_DOCS = "SELECT md5(text) AS digest, count(*) AS n_rows FROM documents GROUP BY text HAVING count(*) > 1"


def _dup_docs(method):
    def run(spark, sf_dir):
        return detect.duplicate_anomalies(table(spark, sf_dir, "documents"), ["text"], method).select(F.md5("text").alias("digest"), "n_rows")

    run.__name__ = "anomalies_dup_documents" + ("" if method == "exact" else f"_{method}")
    return run


for _method in ("exact", "hash64", "bloom"):
    query(_DUP_DOCS)(_dup_docs(_method))


@query("SELECT l_orderkey, l_linenumber, count(*) AS n_rows FROM lineitem GROUP BY l_orderkey, l_linenumber HAVING count(*) > 1")
def anomalies_dup_lineitem(spark, sf_dir):
    return detect.duplicate_anomalies(table(spark, sf_dir, "lineitem"), ["l_orderkey", "l_linenumber"])


@query("SELECT event_id, round(greatest(0, CASE WHEN value = m THEN 0 ELSE 1 - (s * s) / ((value - m) * (value - m)) END), 6) AS score FROM events, (SELECT avg(value) AS m, stddev_samp(value) AS s FROM events)")
def confidence_value(spark, sf_dir):
    events = table(spark, sf_dir, "events")
    stats = events.agg(F.avg("value").alias("mean"), F.stddev_samp("value").alias("stddev"))
    return events.crossJoin(F.broadcast(stats)).select("event_id", F.round(detect.chebyshev(), 6).alias("score"))


_LOW = "CASE WHEN value = m THEN 0 ELSE greatest(0, 1 - (s * s) / ((value - m) * (value - m))) END"


@query(f"""WITH t AS (SELECT event_id, {_LOW} AS single FROM events, (SELECT avg(value) AS m, stddev_samp(value) AS s FROM events))
    SELECT event_id, round(single, 6) AS alone, round(pow(single, 20), 6) AS of_twenty FROM t WHERE single > 0.75""")
def confidence_given_size(spark, sf_dir):
    """How sure it is that a far value is an anomaly, alone and as one of twenty values: less so, as some of twenty lie far by chance."""
    events = table(spark, sf_dir, "events")
    stats = events.agg(F.avg("value").alias("mean"), F.stddev_samp("value").alias("stddev"))
    each = events.crossJoin(F.broadcast(stats)).select("event_id", detect.chebyshev().alias("c"), detect.chebyshev(data_size=20).alias("d"))
    return each.where("c > 0.75").select("event_id", F.round("c", 6).alias("alone"), F.round("d", 6).alias("of_twenty"))


@query("""WITH s AS (SELECT event_type, count(*) AS n_rows FROM events WHERE event_id % 10 = 0 GROUP BY event_type HAVING count(*) > 1)
    SELECT event_type, n_rows, round(1 - pow(0.9, least(CAST(n_rows AS double) * (n_rows - 1) / 2, (SELECT count(*) FROM events))), 9) AS confidence FROM s""")
def near_unique_types(spark, sf_dir):
    """How sure a tenth of the rows makes it that a column isn't a key of all rows."""
    events = table(spark, sf_dir, "events")
    found = detect.near_unique_confidence(events.where("event_id % 10 = 0"), "event_type", events.count(), 0.1)
    return found.withColumn("confidence", F.round("confidence", 9))


@query("SELECT count(value) AS n, round(avg(value), 6) AS mean, round(stddev_samp(value), 6) AS stddev FROM events")
def incremental_moments(spark, sf_dir):
    """The state of all events, merged from states of parts."""
    events = table(spark, sf_dir, "events")
    parts = [detect.moments(events.where(F.col("event_id") % 3 == k), F.col("value")) for k in range(3)]
    mean, stddev = detect.from_moments()
    return detect.merge_moments(*parts).select("n", F.round(mean, 6).alias("mean"), F.round(stddev, 6).alias("stddev"))


_AUDIT = """SELECT flight_id AS row_key, 'source' AS "column", 'structure' AS kind, source AS value FROM flights_like WHERE NOT regexp_matches(source, '^[A-Z]{3}$')
    UNION ALL SELECT flight_id, 'dept_sch', 'time', dept_sch FROM flights_like WHERE flight_id % 307 = 11"""


@query(_AUDIT, "flights_like")
def audit_flights(spark, sf_dir):
    flights = fixture(spark, sf_dir, "flights_like")
    return detect.audit(flights, "flight_id", flight_checks(flights))


@query(f"""WITH a AS ({_AUDIT}) SELECT "column", kind, count(*) AS n_anomalies, count(DISTINCT row_key) AS n_rows FROM a GROUP BY ROLLUP ("column", kind)""", "flights_like")
def audit_rollup(spark, sf_dir):
    return detect.audit_rollup(audit_flights(spark, sf_dir))


@query("SELECT flight_id AS row_key, 'dept_sch' AS \"column\", 'time' AS kind, dept_sch AS value FROM flights_like WHERE flight_id % 307 = 11", "flights_like")
def audit_suppressed(spark, sf_dir):
    """With the user's override: structure anomalies of the source are to be ignored."""
    flights = fixture(spark, sf_dir, "flights_like")
    return detect.audit(flights, "flight_id", flight_checks(flights), suppress=(F.col("kind") == "structure") & (F.col("column") == "source"))


@query("SELECT CAST(0 AS bigint) AS n_left", "flights_like")
def audit_after_repair(spark, sf_dir):
    """Structure anomalies on the repaired view: none are left."""
    flights = fixture(spark, sf_dir, "flights_like")
    return Pipeline(ROUTE_STEPS).audit(flights, "flight_id", flight_checks).where("kind = 'structure'").agg(F.count("*").alias("n_left"))


SHEET_STEPS = (*ROUTE_STEPS, Split.delims("flight_date", ["/", "/"], ["year", "month", "day_of_month"]))


@query("""SELECT flight_id AS row_key, 'source' AS "column", 'structure' AS kind, 0 AS first_step, 0 AS last_step FROM flights_like WHERE NOT regexp_matches(source, '^[A-Z]{3}$')
    UNION ALL SELECT flight_id, 'dept_sch', 'time', 0, 4 FROM flights_like WHERE flight_id % 307 = 11
    UNION ALL SELECT flight_id, 'year', 'digits', 4, 4 FROM flights_like WHERE flight_id % 401 = 7""", "flights_like")
def lineage_flights(spark, sf_dir):
    """The nested error of the year shows only once the date is split."""
    return Pipeline(SHEET_STEPS).trace(fixture(spark, sf_dir, "flights_like"), "flight_id", flight_checks)


@query("""SELECT kind, n_true AS n_found, n_true, n_true AS n_hit, CAST(1 AS double) AS "precision", CAST(1 AS double) AS recall, CAST(1 AS double) AS f1 FROM (
    SELECT 'route' AS kind, count(*) AS n_true FROM flights_like WHERE flight_id % 53 = 0 UNION ALL SELECT 'time', count(*) FROM flights_like WHERE flight_id % 307 = 11
    UNION ALL SELECT 'year', count(*) FROM flights_like WHERE flight_id % 401 = 7 UNION ALL SELECT 'host', count(*) FROM log_like WHERE event_id % 97 = 5)""", "flights_like", "log_like")
def detection_quality(spark, sf_dir):
    """Against the injected errors, by kind: two scans of the sheet, one of them for the year's statistics, and one of the log."""
    flights, log = fixture(spark, sf_dir, "flights_like"), fixture(spark, sf_dir, "log_like")
    year = detect.slot(flights, "flight_date", DATE_PARTS, 0).cast("double")
    mean, deviation = flights.agg(F.avg(year), F.stddev_samp(year)).first()
    sheet = detect.quality_of_flags(flights, [
        ("route", ~S.matches(F.col("source"), CODE), F.expr("flight_id % 53 = 0")),
        ("time", ~S.matches(F.col("dept_sch"), CLOCK), F.expr("flight_id % 307 = 11")),
        ("year", F.abs(year - F.lit(mean)) > detect.SIGMAS * F.lit(deviation), F.expr("flight_id % 401 = 7")),
    ])
    host = F.regexp_extract("line", "^([^ ]+) ", 1)
    return sheet.unionByName(detect.quality_of_flags(log, [("host", ~S.matches(host, IP), F.expr("event_id % 97 = 5"))]))


@query("""WITH found AS (SELECT (EXISTS (SELECT 1 FROM flights_like WHERE NOT regexp_matches(source, '^[A-Z]{3}$')))::int + (EXISTS (SELECT 1 FROM flights_like WHERE length(split_part(flight_date, '/', 1)) <> 4))::int AS rounds)
    SELECT 'integrated' AS way, rounds + 1 AS n_audits, 0 AS n_transforms FROM found UNION ALL SELECT 'decoupled', rounds + 1, rounds FROM found""", "flights_like")
def decoupled_vs_integrated_passes(spark, sf_dir):
    """Passes over the data until an audit finds nothing more to repair: the year's error appears only after the route is repaired and the date split.

    Decoupled, each round writes a file, and the audits read those files.
    """
    import tempfile
    import uuid

    flights = fixture(spark, sf_dir, "flights_like")
    repairs = [("structure", SHEET_STEPS), ("digits", (Format.expr("year", "substring(year, 1, 4)"),))]
    folder = f"{(spark.conf.get('spark.checkpoint.dir', None) or tempfile.mkdtemp(prefix='shapeclean-loop-')).rstrip('/')}/loop-{uuid.uuid4().hex}"
    rows = []
    for way, at in (("integrated", None), ("decoupled", folder)):
        _, passes = loop(flights, "flight_id", repairs, flight_checks, at)
        rows.append((way, passes.count("audit"), passes.count("transform")))
    return spark.createDataFrame(rows, "way string, n_audits int, n_transforms int")


_YEARS = "SELECT flight_id, split_part(flight_date, '/', 1) AS year FROM flights_like"


@query(f"""WITH y AS ({_YEARS}), s AS (SELECT year FROM y ORDER BY md5(CAST(flight_id AS varchar)), CAST(flight_id AS varchar) LIMIT 100),
    c AS (SELECT min(length(year)) AS a, max(length(year)) AS b FROM s)
    SELECT flight_id AS row_key, 'year' AS "column", 'structure' AS kind, year AS value FROM y, c WHERE NOT regexp_matches(year, '^-?[0-9]+$') OR a = b AND length(year) <> a""", "flights_like")
def audit_reinferred(spark, sf_dir):
    """Nested errors without a check written by hand: the split makes new columns, their structures are inferred, and what they don't parse is listed."""
    return Pipeline(SHEET_STEPS).audit_inferred(fixture(spark, sf_dir, "flights_like"), "flight_id", D.DomainLibrary.default())


@query("""SELECT 'classes' AS library, count(*) FILTER (NOT regexp_matches(code, '^[A-Za-z]+$')) AS n FROM (SELECT regexp_extract(sentence, ', ([A-Z]{3}) to', 1) AS code FROM travel_like)
    UNION ALL SELECT 'domains', count(*) FROM travel_like WHERE o_orderkey % 53 = 0""", "travel_like")
def classes_versus_domains(spark, sf_dir):
    """False codes that a structure of character classes finds, and that one with a code set finds."""
    travel = fixture(spark, sf_dir, "travel_like").select("o_orderkey", F.regexp_extract("sentence", ", ([A-Z]{3}) to", 1).alias("code"))
    classes = S.Structure.of(character_class_library()["Letters"])
    codes = S.Structure.of(D.members("RegionCode", CODES))
    parts = [detect.structural_anomalies(travel, "code", s).agg(F.lit(name).alias("library"), F.count("*").alias("n")) for name, s in (("classes", classes), ("domains", codes))]
    return parts[0].unionByName(parts[1])


@query("SELECT count(*) AS n_beyond FROM customer, (SELECT avg(c_acctbal) AS m, stddev_samp(c_acctbal) AS s FROM customer) WHERE abs(c_acctbal - m) > 2 * s")
def acctbal_outliers(spark, sf_dir):
    return detect.sigma_anomalies(table(spark, sf_dir, "customer"), F.col("c_acctbal")).agg(F.count("*").alias("n_beyond"))


@query("""SELECT event_id, round(value, 6) AS value FROM (SELECT event_id, value, avg(value) OVER w AS m, stddev_samp(value) OVER w AS s FROM events WINDOW w AS (PARTITION BY event_type ORDER BY event_id ROWS BETWEEN 50 PRECEDING AND 1 PRECEDING)) WHERE abs(value - m) > 2 * s""")
def moving_sigma(spark, sf_dir):
    return detect.moving_sigma(table(spark, sf_dir, "events"), "value", "event_id", ["event_type"]).select("event_id", F.round("value", 6).alias("value"))
