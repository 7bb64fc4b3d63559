"""Inputs derived from the given tables by expressions over their keys, with known errors; each also as DuckDB SQL.

The definitions are in SQL that both engines read alike, so a fixture is one text.
"""

from __future__ import annotations

from pyspark.sql import DataFrame, SparkSession

_YMD = "lpad(CAST(extract(year FROM {d}) AS string), 4, '0') || '/' || lpad(CAST(extract(month FROM {d}) AS string), 2, '0') || '/' || lpad(CAST(extract(day FROM {d}) AS string), 2, '0')"
_HHMM = "lpad(CAST({h} AS string), 2, '0') || ':' || lpad(CAST({m} AS string), 2, '0')"
_YMD_O = _YMD.format(d="o_orderdate")
_DAY = "CASE o_orderkey % 7 WHEN 0 THEN 'M' WHEN 1 THEN 'Tu' WHEN 2 THEN 'W' WHEN 3 THEN 'Th' WHEN 4 THEN 'F' WHEN 5 THEN 'Sa' ELSE 'Su' END"
_MONTHS = "CASE extract(month FROM ts) WHEN 1 THEN 'Jan' WHEN 2 THEN 'Feb' WHEN 3 THEN 'Mar' WHEN 4 THEN 'Apr' WHEN 5 THEN 'May' WHEN 6 THEN 'Jun' WHEN 7 THEN 'Jul' WHEN 8 THEN 'Aug' WHEN 9 THEN 'Sep' WHEN 10 THEN 'Oct' WHEN 11 THEN 'Nov' ELSE 'Dec' END"
_DD = "lpad(CAST(extract(day FROM ts) AS string), 2, '0')"
_HMS = "lpad(CAST(extract(hour FROM ts) AS string), 2, '0') || ':' || lpad(CAST(extract(minute FROM ts) AS string), 2, '0') || ':' || lpad(CAST(CAST(floor(extract(second FROM ts)) AS int) AS string), 2, '0')"
_CODE = "CASE {k} WHEN 0 THEN 'AFR' WHEN 1 THEN 'AME' WHEN 2 THEN 'ASI' WHEN 3 THEN 'EUR' ELSE 'MID' END"
_S = lambda x: f"CAST({x} AS string)"
_FIRST, _SECOND = "split_part(p_name, ' ', 1)", "split_part(p_name, ' ', 2)"

_FLIGHTS = f"""
SELECT o_orderkey AS flight_id,
    {_S("o_orderkey * 37 % 181 - 60")} AS delay, c_mktsegment AS carrier,
    CASE WHEN o_orderkey % 53 = 0 THEN upper(substr(r1.r_name, 1, 3)) || ' to ' || upper(substr(r2.r_name, 1, 3)) ELSE upper(substr(r1.r_name, 1, 3)) END AS source,
    CASE WHEN o_orderkey % 53 = 0 THEN '' ELSE upper(substr(r2.r_name, 1, 3)) END AS dest,
    CASE WHEN o_orderkey % 401 = 7 THEN substr({_YMD_O}, 1, 4) || '8' || substr({_YMD_O}, 5) ELSE {_YMD_O} END AS flight_date,
    {_DAY} AS day,
    CASE WHEN o_orderkey % 307 = 11 THEN '25:71' ELSE {_HHMM.format(h="o_orderkey % 24", m="o_orderkey * 13 % 60")} END AS dept_sch,
    {_HHMM.format(h="(o_orderkey + 2) % 24", m="o_orderkey * 17 % 60")} AS arr_sch
FROM orders JOIN customer ON o_custkey = c_custkey JOIN nation ON c_nationkey = n_nationkey
    JOIN region r1 ON n_regionkey = r1.r_regionkey JOIN region r2 ON r2.r_regionkey = (o_orderkey * 7 + 3) % 5"""

_LOG = f"""
SELECT event_id, CASE WHEN event_id % 97 = 5 THEN 'host' || {_S("user_id % 50")} || '.example.com'
        ELSE {_S("1 + user_id % 223")} || '.' || {_S("event_id % 256")} || '.' || {_S("event_id * 7 % 256")} || '.' || {_S("event_id * 13 % 256")} END
    || ' - - [' || {_DD} || '/' || {_MONTHS} || '/' || {_S("extract(year FROM ts)")} || ':' || {_HMS} || '] "GET /' || event_type || '/p' || {_S("event_id % 50")} || '.html HTTP/1.0" '
    || CASE WHEN event_id % 11 = 0 THEN '404' ELSE '200' END || ' ' || {_S("event_id * 31 % 5000")} AS line
FROM events"""

_NAMES = f"SELECT p_partkey, CASE WHEN p_partkey % 2 = 1 THEN {_SECOND} || ', ' || {_FIRST} ELSE p_name END AS full_name FROM part"

FIXTURES: dict[str, str] = {
    "flights_like": _FLIGHTS,
    "log_like": _LOG,
    "names_like": _NAMES,
    "payroll_like": f"""SELECT p_partkey, CASE WHEN p_partkey % 3 = 2 THEN p_name ELSE {_SECOND} || ', ' || {_FIRST} END || ' , $'
        || {_S("CAST(floor((p_partkey * 7919 % 90000) / 1000.0) AS int) + 10")} || ',' || lpad({_S("p_partkey * 7919 % 1000")}, 3, '0') AS entry FROM part""",
    "routes_like": f"""SELECT o_orderkey, {_CODE.format(k="o_orderkey % 5")} || CASE o_orderkey % 3 WHEN 0 THEN ' to ' WHEN 1 THEN ' - ' ELSE ' / ' END || {_CODE.format(k="(o_orderkey * 7 + 3) % 5")} AS route FROM orders""",
    "address_like": f"""SELECT c_custkey, {_S("c_custkey + 1")} || ' ' || c_mktsegment || ' #' || {_S("c_nationkey")} || ' , ' || replace(r_name, ' ', '') || ' , '
        || substr(r_name, 1, 2) || ' ' || lpad({_S("c_custkey * 97 % 100000")}, 5, '0') AS address FROM customer JOIN nation ON c_nationkey = n_nationkey JOIN region ON n_regionkey = r_regionkey""",
    "listing_like": f"""SELECT o_orderkey, p_name || ' by ' || p_brand || ', et. al ' || p_type || ' (' || {_YMD_O} || ') $' || {_S("CAST(floor(o_totalprice) AS bigint)")} || '.00' AS listing
        FROM orders JOIN part ON p_partkey = o_orderkey % 200""",
    "scores_long": "SELECT o_custkey, o_orderpriority, count(*) AS n_orders FROM orders GROUP BY o_custkey, o_orderpriority",
    "scores_wide": """SELECT o_custkey, sum(CASE WHEN o_orderpriority = '1-URGENT' THEN 1 END) AS urgent, sum(CASE WHEN o_orderpriority = '2-HIGH' THEN 1 END) AS high,
        sum(CASE WHEN o_orderpriority = '3-MEDIUM' THEN 1 END) AS medium, sum(CASE WHEN o_orderpriority = '4-NOT SPECIFIED' THEN 1 END) AS unspecified,
        sum(CASE WHEN o_orderpriority = '5-LOW' THEN 1 END) AS low FROM orders GROUP BY o_custkey""",
    "flag_counts": "SELECT l_suppkey, l_returnflag, count(*) AS n FROM lineitem GROUP BY l_suppkey, l_returnflag",
    "wide_line": f"SELECT o_orderkey, {_S('o_orderkey')} || ',' || {_S('o_custkey')} || ',' || o_orderstatus || ',' || {_YMD_O} || ',' || o_orderpriority AS line FROM orders",
    "travel_like": f"""SELECT o_orderkey, f.full_name || ', ' || CASE WHEN o_orderkey % 53 = 0 THEN 'XXX' ELSE {_CODE.format(k="o_orderkey % 5")} END || ' to ' || {_CODE.format(k="(o_orderkey * 7 + 3) % 5")}
        || ' on ' || {_YMD_O} || ' ' || c_mktsegment AS sentence FROM orders JOIN customer ON o_custkey = c_custkey JOIN ({_NAMES}) f ON f.p_partkey = o_orderkey % 200""",
    "clock_like": f"""SELECT event_id, CASE event_id % 7 WHEN 0 THEN 'Mon' WHEN 1 THEN 'Tue' WHEN 2 THEN 'Wed' WHEN 3 THEN 'Thu' WHEN 4 THEN 'Fri' WHEN 5 THEN 'Sat' ELSE 'Sun' END
        || ' ' || {_MONTHS} || ' ' || {_DD} || ' ' || {_HMS} || ' ' || {_S("extract(year FROM ts)")} AS stamp FROM events""",
    "word_time_like": f"SELECT event_id, {_DD} || ' January ' || substr({_HMS}, 1, 5) AS v FROM events",
    "constants_like": "SELECT event_id, 'HTTP' AS proto, '/1.0' AS version FROM events",
}
TABLES = ("region", "nation", "customer", "supplier", "part", "orders", "lineitem", "events")


def fixture(spark: SparkSession, sf_dir: str, name: str) -> DataFrame:
    """The fixture over the tables of a folder, which are passed to the query by name and so need no views."""
    text = FIXTURES[name]
    needed = {t: spark.read.parquet(f"{sf_dir}/{t}.parquet") for t in TABLES if f" {t}" in text.replace("\n", " ")}
    for t in needed:
        text = _with_marker(text, t)
    return spark.sql(text, **needed)


def _with_marker(text: str, table: str) -> str:
    import re

    return re.sub(rf"\b(FROM|JOIN) {table}\b", rf"\1 {{{table}}}", text)


def duck(name: str) -> str:
    """The same for DuckDB."""
    return FIXTURES[name].replace("AS string)", "AS varchar)")
