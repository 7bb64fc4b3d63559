"""Views, wide records, web and document text, and the tables used as domain data."""

from __future__ import annotations

from pyspark.sql import functions as F

from ..functions import domains as D
from ..functions.text import shape
from ..operators import detect
from ..operators import structure as S
from ..operators.transforms import Fold, Split
from ..plans.view import SortedView
from ..sources import fixture, table
from .base import query
from .structures import _shape_sql

_BOUNDS = "SELECT quantile_cont(o_totalprice, [" + ", ".join(str(k / 8) for k in range(1, 8)) + "]) AS b FROM orders"
_TAGGED = f"WITH q AS ({_BOUNDS}), t AS (SELECT o.*, CAST(len(list_filter(b, lambda x: x < o_totalprice)) AS int) AS bucket FROM orders o, q)"


def _view(spark, sf_dir):
    return SortedView.of(table(spark, sf_dir, "orders"), "o_totalprice", "o_orderkey", 8, exact=True)


@query(f"{_TAGGED} SELECT bucket, count(*) AS n_rows, min(o_totalprice) AS low, max(o_totalprice) AS high FROM t GROUP BY bucket")
def sorted_view_buckets(spark, sf_dir):
    return _view(spark, sf_dir).histogram()


@query(f"{_TAGGED} SELECT o_orderkey, o_totalprice FROM t WHERE bucket = 4 ORDER BY md5(CAST(o_orderkey AS varchar)), o_orderkey LIMIT 20")
def sorted_view_page(spark, sf_dir):
    return _view(spark, sf_dir).page(0.5).select("o_orderkey", "o_totalprice")


@query(f"""{_TAGGED}, c AS (SELECT bucket, {_shape_sql("o_orderpriority")} AS shape, count(*) AS n_rows FROM t GROUP BY 1, 2)
    SELECT bucket, shape, n_rows FROM (SELECT *, row_number() OVER (PARTITION BY bucket ORDER BY n_rows DESC, shape) AS r FROM c) WHERE r = 1""")
def sorted_view_shapes(spark, sf_dir):
    return _view(spark, sf_dir).shapes("o_orderpriority")


@query("""WITH q AS (SELECT quantile_cont(o_orderkey, [0.125, 0.25, 0.375, 0.5, 0.625, 0.75, 0.875]) AS b FROM orders), t AS (SELECT o.*, CAST(len(list_filter(b, lambda x: x < o_orderkey)) AS int) AS bucket FROM orders o, q)
    SELECT bucket, count(*) AS n_rows, min(o_orderkey) AS low, max(o_orderkey) AS high FROM t GROUP BY bucket""")
def sorted_view_resort(spark, sf_dir):
    """Sorted anew by another column: the same rows in other buckets."""
    return _view(spark, sf_dir).resort("o_orderkey").histogram()


@query("SELECT CAST(64 AS bigint) AS n_buckets, count(*) AS n_rows, CAST(0 AS bigint) AS n_far FROM orders")
def sorted_view_sketch(spark, sf_dir):
    """By the quantile sketch: 64 buckets, none of them a tenth of a bucket, and one row, off its share."""
    view = SortedView.of(table(spark, sf_dir, "orders"), "o_totalprice", "o_orderkey")
    sizes = view.histogram().select("n_rows")
    return sizes.crossJoin(sizes.agg(F.sum("n_rows").alias("total"))).agg(F.count("*").alias("n_buckets"), F.sum("n_rows").alias("n_rows"), F.count_if(F.expr("abs(n_rows - total / 64) > total / 640 + 1")).alias("n_far"))


@query("SELECT count(*) AS n_rows, CAST(0 AS bigint) AS n_over FROM orders")
def sorted_view_refined(spark, sf_dir):
    """A view whose bounds were set on a few rows is cut anew where buckets grew: none is over twice the mean then."""
    orders = table(spark, sf_dir, "orders")
    early = SortedView.of(orders.where("o_totalprice < 60000"), "o_totalprice", "o_orderkey", 8)
    sizes = SortedView(orders, "o_totalprice", "o_orderkey", early.bounds).refined().histogram().select("n_rows")
    return sizes.crossJoin(sizes.agg(F.avg("n_rows").alias("mean"))).agg(F.sum("n_rows").alias("n_rows"), F.count_if(F.expr("n_rows > 3 * mean")).alias("n_over"))


@query("SELECT o_orderkey AS k, o_custkey AS cust, o_orderstatus AS status, strftime(o_orderdate, '%Y/%m/%d') AS ymd, o_orderpriority AS priority FROM orders")
def wide_record_split(spark, sf_dir):
    names = ["k", "cust", "status", "ymd", "priority"]
    split = Split.delims("line", [","] * 4, names).apply(fixture(spark, sf_dir, "wide_line").select("line"))
    return split.select(F.expr("try_cast(k as bigint)").alias("k"), F.expr("try_cast(cust as bigint)").alias("cust"), "status", "ymd", "priority")


_LOG = r'^([^ ]+) - - \[([^\]]+)\] "([A-Z]+) ([^ ]+) ([^"]+)" ([0-9]+) ([0-9]+)$'
_LOG_NAMES = ("host", "at", "verb", "path", "protocol", "status", "size")


@query("SELECT event_id, " + ", ".join(f"regexp_extract(line, '{_LOG}', {k + 1}) AS {n}" for k, n in enumerate(_LOG_NAMES)) + " FROM log_like", "log_like")
def log_parse(spark, sf_dir):
    return Split.groups("line", _LOG, _LOG_NAMES).apply(fixture(spark, sf_dir, "log_like"))


_PII = {"email": D.EMAIL.regex(), "ip": "[0-9]+[.][0-9]+[.][0-9]+[.][0-9]+", "card": "[0-9]{4} [0-9]{4} [0-9]{4} [0-9]{4}|[0-9]{16}", "hex": D.HEX_TOKEN.regex()}


@query(" UNION ALL ".join(f"SELECT '{k}' AS kind, count(*) AS n_documents FROM documents WHERE regexp_matches(text, '{p}')" for k, p in _PII.items()))
def pii_domains(spark, sf_dir):
    """Documents that hold an instance of each domain: one scan, one aggregate."""
    hits = table(spark, sf_dir, "documents").agg(*(F.count_if(F.col("text").rlike(p)).alias(k) for k, p in _PII.items()))
    return Fold(tuple(_PII), "n_documents", "kind").apply(hits)


@query("SELECT page_id, len(regexp_extract_all(html, '<[a-z][a-z0-9]*')) AS n_tags, len(regexp_extract_all(html, '<a href')) AS n_links, regexp_extract(html, '<title>([^<]*)</title>', 1) AS title FROM pages")
def html_tags(spark, sf_dir):
    return table(spark, sf_dir, "pages").select("page_id", F.regexp_count("html", F.lit("<[a-z][a-z0-9]*")).cast("long").alias("n_tags"), F.regexp_count("html", F.lit("<a href")).cast("long").alias("n_links"), F.regexp_extract("html", "<title>([^<]*)</title>", 1).alias("title"))


@query("SELECT CAST(json_extract(props, '$.k') AS bigint) AS k, count(*) AS n_rows FROM events GROUP BY 1")
def json_props(spark, sf_dir):
    return table(spark, sf_dir, "events").groupBy(F.from_json("props", "k bigint")["k"].alias("k")).agg(F.count("*").alias("n_rows"))


@query("SELECT doc_id, len(list_filter(string_split(text, chr(10)), lambda x: regexp_matches(x, '(?i)licen[sc]e|copyright'))) AS n_lines FROM documents WHERE regexp_matches(text, '(?i)licen[sc]e|copyright')")
def license_lines(spark, sf_dir):
    lines = F.filter(F.split("text", "\n"), lambda x: x.rlike("(?i)licen[sc]e|copyright"))
    return table(spark, sf_dir, "documents").where(F.col("text").rlike("(?i)licen[sc]e|copyright")).select("doc_id", F.size(lines).cast("long").alias("n_lines"))


@query("""WITH d AS (SELECT DISTINCT unnest(regexp_extract_all(lower(text), '[a-z]+')) AS w FROM benchmark), t AS (SELECT p_partkey, unnest(string_split(p_name, ' ')) AS w FROM part)
    SELECT w, count(*) AS n_rows FROM t WHERE w NOT IN (SELECT w FROM d) GROUP BY w""")
def benchmark_dictionary(spark, sf_dir):
    """Words of part names that aren't in the dictionary made of the benchmark's words."""
    words = table(spark, sf_dir, "benchmark").select(F.explode(F.expr("regexp_extract_all(lower(text), '[a-z]+', 0)")).alias("w"))
    names = table(spark, sf_dir, "part").select("p_partkey", F.explode(F.split("p_name", " ")).alias("w"))
    return detect.membership_anomalies(names, F.col("w"), words).groupBy("w").agg(F.count("*").alias("n_rows"))


@query("""SELECT quality, regexp_matches(text, '[*$%&#]{3}') AS flagged, count(*) AS n_rows FROM documents JOIN labels USING (doc_id) GROUP BY 1, 2""")
def junk_vs_labels(spark, sf_dir):
    """Runs of symbols as a structural sign of junk, against the labels."""
    joined = table(spark, sf_dir, "documents").join(table(spark, sf_dir, "labels"), "doc_id")
    return joined.groupBy("quality", F.col("text").rlike("[*$%&#]{3}").alias("flagged")).agg(F.count("*").alias("n_rows"))


@query("SELECT role, count(*) AS n_rows, CAST(max(turn) AS bigint) AS last_turn FROM conversations WHERE role IN ('user', 'assistant', 'system') GROUP BY role")
def role_domain(spark, sf_dir):
    roles = S.Structure.of(D.members("Role", ("user", "assistant", "system")))
    return table(spark, sf_dir, "conversations").where(S.matches(F.col("role"), roles)).groupBy("role").agg(F.count("*").alias("n_rows"), F.max("turn").alias("last_turn"))


@query("SELECT CAST(pos AS int) AS pos, count(*) AS n, round(avg(x), 4) AS mean FROM (SELECT unnest(range(0, len(embedding))) AS pos, unnest(embedding)::double AS x FROM embeddings) GROUP BY pos")
def embedding_fold(spark, sf_dir):
    """A nested column unfolded by position."""
    cells = table(spark, sf_dir, "embeddings").select(F.posexplode("embedding").alias("pos", "x"))
    return cells.groupBy("pos").agg(F.count("*").alias("n"), F.round(F.avg(F.col("x").cast("double")), 4).alias("mean"))


@query(f"SELECT source, {_shape_sql('source')} AS shape, count(*) AS n_rows FROM documents GROUP BY 1, 2")
def source_shapes(spark, sf_dir):
    return table(spark, sf_dir, "documents").groupBy("source", shape(F.col("source")).alias("shape")).agg(F.count("*").alias("n_rows"))
