"""URL filtering by a temporal list join: dated list entries become validity intervals, and every capture is judged by the entries active when it was fetched."""

from __future__ import annotations

from pyspark.sql import Column, DataFrame, Window
from pyspark.sql import functions as F

from .common import if_small, written


def host_of(url: Column) -> Column:
    """Lower-case host of a URL, without user, port and final dot; '' if there is none."""
    rest = F.regexp_extract(F.coalesce(url.cast("string"), F.lit("")), r"^[A-Za-z][A-Za-z0-9+.-]*://([^/?#]*)", 1)
    return F.lower(F.regexp_replace(F.regexp_replace(rest, r"^.*@", ""), r"\.?(:[0-9]*)?$", ""))


def path_of(url: Column) -> Column:
    """Path without query, fragment and final slash."""
    return F.regexp_replace(F.regexp_extract(F.coalesce(url.cast("string"), F.lit("")), r"^[A-Za-z][A-Za-z0-9+.-]*://[^/?#]*([^?#]*)", 1), r"/+$", "")


def patterns_of(host: Column, path: Column) -> Column:
    """All patterns that cover a capture: the host, its parent domains of two labels or more, and the host with each prefix of the path's segments.

    Their number is that of the URL's own labels and segments.
    """
    none = F.array().cast("array<string>")
    labels, segments = F.split(host, "[.]"), F.filter(F.split(path, "/"), lambda x: x != "")
    parents = F.transform(F.sequence(F.lit(0), F.greatest(F.size(labels) - 2, F.lit(0))), lambda k: F.array_join(F.slice(labels, k + 1, F.size(labels)), "."))
    prefixes = F.when(F.size(segments) > 0, F.transform(F.sequence(F.lit(1), F.greatest(F.size(segments), F.lit(1))), lambda k: F.concat(host, F.lit("/"), F.array_join(F.slice(segments, F.lit(1), k), "/")))).otherwise(none)
    return F.when(host == "", none).otherwise(F.array_distinct(F.concat(parents, prefixes)))


def _host_lowered(pattern: Column) -> Column:
    host = F.substring_index(pattern, "/", 1)
    return F.concat(F.lower(host), F.substr(pattern, F.length(host) + 1))


def intervals(entries: DataFrame, list_col: str = "list_id", pattern_col: str = "pattern", action_col: str = "action", at_col: str = "at") -> DataFrame:
    """(list_id, pattern, valid_from, valid_to) from entries that add or remove a pattern at a time; an open interval has no end.

    A pattern is listed from an 'add' to its next entry on that list. Of entries at the same time a removal counts last. Repeated
    entries count once; entries with a null or another action do not count. A pattern's host counts in lower case, its path as written.
    """
    entry = entries.select(F.col(list_col).cast("string").alias("list_id"), _host_lowered(F.col(pattern_col).cast("string")).alias("pattern"), F.col(action_col).alias("action"), F.col(at_col).alias("valid_from"))
    entry = entry.where("list_id is not null and pattern is not null and valid_from is not null and action in ('add', 'remove')").distinct()
    order = Window.partitionBy("list_id", "pattern").orderBy("valid_from", "action")
    spans = entry.withColumn("valid_to", F.lead("valid_from").over(order))
    return spans.where("action = 'add' and (valid_to is null or valid_to > valid_from)").drop("action")


def judge(captures: DataFrame, entries: DataFrame, id_col: str = "page_id", url_col: str = "url", at_col: str = "fetched") -> DataFrame:
    """A row per capture: its id, fetched, host, n_active (list entries active at that time), lists (sorted, comma-joined), pattern (the longest), blocked.

    A null url or time matches nothing. Captures that repeat an id are rows of their own. A verdict depends on url and time alone, so
    each pair of these is judged once, and a hot url is no hot task: the intervals are broadcast while they are small, and are else
    joined by a sort-merge join that splits skew, as are the verdicts. Empty tables give no rows, or none blocked. Columns other
    than those named are not read.
    """
    spans = if_small(written(intervals(entries).withColumnRenamed("pattern", "listed")))
    rows = captures.select(F.col(id_col).alias("id"), F.col(at_col).alias("fetched"), F.col(url_col).cast("string").alias("url"))
    places = rows.where("url is not null and fetched is not null").select("fetched", "url").distinct()
    active = places.withColumn("pattern", F.explode(patterns_of(host_of(F.col("url")), path_of(F.col("url")))))
    active = active.join(spans, F.expr("pattern = listed AND fetched >= valid_from AND (valid_to IS NULL OR fetched < valid_to)"))
    found = active.groupBy(F.col("fetched").alias("at"), F.col("url").alias("of")).agg(
        F.count("*").alias("n_active"),
        F.array_join(F.array_sort(F.collect_set("list_id")), ",").alias("lists"),
        F.max(F.struct(F.length("listed").alias("n"), F.col("listed").alias("p")))["p"].alias("pattern"),
    )
    judged = rows.join(if_small(written(found)), F.expr("fetched = at AND url = of"), "left")
    n = F.coalesce("n_active", F.lit(0))
    return judged.select(F.col("id").alias(id_col), "fetched", host_of(F.col("url")).alias("host"), n.alias("n_active"), F.coalesce("lists", F.lit("")).alias("lists"), "pattern", (n > 0).alias("blocked"))


DEEP_HOST, DEEP_PATH = "a.b.c.d.e.f.g.h.i.j.k", "Shop/s1/s2/s3/s4/s5/s6/s7/s8/s9"


def fixture(pages: DataFrame) -> tuple[DataFrame, DataFrame]:
    """Captures and list entries made of the pages by rule: the tables have no fetch times and no lists.

    A page's capture is on day page_id modulo 360. Hosts and host sections are put on lists, and taken off, on days told by their
    md5; two named hosts are listed from the first day, and one registered domain for a while. Each 40th page has a second
    capture, of a host of many labels and a path of many segments with capitals, each 41st its own again, and each 43rd none but a null url.
    """
    day = F.pmod(F.col("page_id"), F.lit(360)).cast("int").alias("fetched")
    deep = F.concat(F.lit(f"https://{DEEP_HOST.upper()}."), host_of(F.col("url")), F.lit(f"/{DEEP_PATH}/end?q#f"))
    captures = pages.select("page_id", "url", day)
    for each, url in ((40, deep), (41, F.col("url")), (43, F.lit(None).cast("string"))):
        captures = captures.unionByName(pages.where(F.col("page_id") % each == 0).select("page_id", url.alias("url"), day))
    hosts = pages.select(host_of(F.col("url")).alias("host"), F.split_part(path_of(F.col("url")), F.lit("/"), F.lit(2)).alias("section")).where("host <> ''").distinct()
    code = F.expr("ascii(substr(md5(host), 1, 1)) * 7 + ascii(substr(md5(host), 2, 1)) * 13 + ascii(substr(md5(host), 3, 1)) * 29")
    hosts = written(hosts.withColumn("code", code))
    one = hosts.select("host", "code").distinct()
    entry = lambda rows, name, pattern, action, day: rows.select(F.lit(name).alias("list_id"), F.expr(pattern).alias("pattern"), F.lit(action).alias("action"), F.expr(day).cast("int").alias("at"))
    parts = [
        entry(one.where("code % 5 = 0"), "reported", "host", "add", "code % 300"),
        entry(one.where("code % 5 = 0 and code % 2 = 0"), "reported", "host", "remove", "code % 300 + 60"),
        entry(one.where("code % 5 = 0 and code % 4 = 0"), "reported", "host", "add", "code % 300 + 120"),
        entry(hosts.where("code % 7 = 0 and section <> ''"), "sections", "host || '/' || section", "add", "code % 200"),
        entry(one.where("host like '%spam-farm.%' or host like '%cheap-pills.%'"), "known", "host", "add", "0"),
        entry(one.where("code % 3 = 0"), "deep", f"'{DEEP_HOST}.' || upper(host) || '/{DEEP_PATH}'", "add", "code % 100"),
        entry(one.where("code % 3 = 1"), "deep", f"'{DEEP_HOST}.' || host || '/{DEEP_PATH.lower()}'", "add", "0"),
        entry(one.limit(1), "domains", "'example.org'", "add", "100"),
        entry(one.limit(1), "domains", "'example.org'", "remove", "200"),
    ]
    entries = parts[0]
    for part in parts[1:]:
        entries = entries.unionByName(part)
    return captures, entries


_HOST, _PATH = r"lower(regexp_extract(url, '^[A-Za-z][A-Za-z0-9+.-]*://([^/?#]*)', 1))", r"regexp_replace(regexp_extract(url, '^[A-Za-z][A-Za-z0-9+.-]*://[^/?#]*([^?#]*)', 1), '/+$', '')"
ORACLE = f"""
WITH u AS (
    SELECT page_id, url FROM pages
    UNION ALL SELECT page_id, 'https://{DEEP_HOST.upper()}.' || {_HOST} || '/{DEEP_PATH}/end?q#f' FROM pages WHERE page_id % 40 = 0
    UNION ALL SELECT page_id, url FROM pages WHERE page_id % 41 = 0
    UNION ALL SELECT page_id, NULL FROM pages WHERE page_id % 43 = 0),
p AS (SELECT row_number() OVER () AS r, page_id, CAST(page_id % 360 AS INT) AS fetched, coalesce({_HOST}, '') AS host, coalesce({_PATH}, '') AS path FROM u),
h AS (SELECT DISTINCT {_HOST} AS host, split_part({_PATH}, '/', 2) AS section, ascii(substr(md5({_HOST}), 1, 1)) * 7 + ascii(substr(md5({_HOST}), 2, 1)) * 13 + ascii(substr(md5({_HOST}), 3, 1)) * 29 AS code FROM pages WHERE {_HOST} <> ''),
spans AS (
    SELECT DISTINCT 'reported' AS list_id, host AS listed, code % 300 AS valid_from, CASE WHEN code % 2 = 0 THEN code % 300 + 60 END AS valid_to FROM h WHERE code % 5 = 0
    UNION ALL SELECT DISTINCT 'reported', host, code % 300 + 120, NULL FROM h WHERE code % 5 = 0 AND code % 4 = 0
    UNION ALL SELECT DISTINCT 'sections', host || '/' || section, code % 200, NULL FROM h WHERE code % 7 = 0 AND section <> ''
    UNION ALL SELECT DISTINCT 'known', host, 0, NULL FROM h WHERE host LIKE '%spam-farm.%' OR host LIKE '%cheap-pills.%'
    UNION ALL SELECT DISTINCT 'deep', '{DEEP_HOST}.' || host || '/{DEEP_PATH}', code % 100, NULL FROM h WHERE code % 3 = 0
    UNION ALL SELECT DISTINCT 'deep', '{DEEP_HOST}.' || host || '/{DEEP_PATH.lower()}', 0, NULL FROM h WHERE code % 3 = 1
    UNION ALL SELECT 'domains', 'example.org', 100, 200),
a AS (
    SELECT r, page_id, fetched, host, list_id, listed FROM p LEFT JOIN spans ON
        (host = listed OR ends_with(host, '.' || listed) OR starts_with(host || path || '/', listed || '/') AND contains(listed, '/'))
        AND fetched >= valid_from AND (valid_to IS NULL OR fetched < valid_to))
SELECT page_id, fetched, host, count(listed) AS n_active, coalesce(string_agg(DISTINCT list_id, ',' ORDER BY list_id), '') AS lists,
    arg_max(listed, length(listed)) AS pattern, count(listed) > 0 AS blocked
FROM a GROUP BY r, page_id, fetched, host
"""
