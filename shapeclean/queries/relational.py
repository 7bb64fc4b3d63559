"""The relational surface around cleaning: joins, aggregates, windows, sets, functions, streams, sources and sinks."""

from __future__ import annotations

import tempfile

import pandas as pd
from pyspark.sql import Window
from pyspark.sql import functions as F

from .. import streaming
from ..operators import structure as S
from ..plans.pipeline import Pipeline
from ..operators.transforms import Format, Select
from ..sources import read_source, table
from .base import query


def _simple(name, oracle, build, *tables):
    def run(spark, sf_dir):
        return build(*(table(spark, sf_dir, t) for t in tables))

    run.__name__ = name
    query(oracle)(run)


_NATIONS = "SELECT n_name, r_name FROM nation {} JOIN (SELECT * FROM region WHERE r_regionkey <> 2) r ON n_regionkey = r_regionkey"
_some = lambda r: r.where("r_regionkey <> 2")
_on = lambda: F.expr("n_regionkey = r_regionkey")  # noqa: E731  made once there is a session
_simple("rel_join_inner", _NATIONS.format("INNER"), lambda n, r: n.join(F.broadcast(_some(r)), _on()).select("n_name", "r_name"), "nation", "region")
_simple("rel_join_left", _NATIONS.format("LEFT"), lambda n, r: n.join(_some(r), _on(), "left").select("n_name", "r_name"), "nation", "region")
_simple("rel_join_full", _NATIONS.format("FULL"), lambda n, r: n.join(_some(r), _on(), "full").select("n_name", "r_name"), "nation", "region")
_simple("rel_join_semi", "SELECT c_custkey FROM customer WHERE c_custkey IN (SELECT o_custkey FROM orders WHERE o_totalprice > 400000)", lambda c, o: c.join(o.where("o_totalprice > 400000"), F.expr("c_custkey = o_custkey"), "left_semi").select("c_custkey"), "customer", "orders")
_simple("rel_join_anti", "SELECT c_custkey FROM customer WHERE c_custkey NOT IN (SELECT o_custkey FROM orders WHERE o_totalprice > 400000)", lambda c, o: c.join(o.where("o_totalprice > 400000"), F.expr("c_custkey = o_custkey"), "left_anti").select("c_custkey"), "customer", "orders")
_simple("rel_join_cross_stats", "SELECT count(*) AS n FROM orders, (SELECT avg(o_totalprice) AS m FROM orders) WHERE o_totalprice > m", lambda o: o.crossJoin(F.broadcast(o.agg(F.avg("o_totalprice").alias("m")))).where("o_totalprice > m").agg(F.count("*").alias("n")), "orders")
_simple("rel_join_range", "SELECT s_suppkey, count(*) AS n FROM supplier JOIN customer ON c_nationkey = s_nationkey AND c_acctbal BETWEEN s_acctbal - 500 AND s_acctbal + 500 GROUP BY s_suppkey", lambda s, c: s.join(c, F.expr("c_nationkey = s_nationkey AND c_acctbal BETWEEN s_acctbal - 500 AND s_acctbal + 500")).groupBy("s_suppkey").agg(F.count("*").alias("n")), "supplier", "customer")
_simple("rel_join_self_dup", "SELECT a.o_orderkey AS a, b.o_orderkey AS b FROM orders a JOIN orders b ON a.o_custkey = b.o_custkey AND a.o_orderdate = b.o_orderdate AND a.o_orderkey < b.o_orderkey", lambda o: o.alias("a").join(o.alias("b"), F.expr("a.o_custkey = b.o_custkey AND a.o_orderdate = b.o_orderdate AND a.o_orderkey < b.o_orderkey")).select(F.col("a.o_orderkey").alias("a"), F.col("b.o_orderkey").alias("b")), "orders")


def _asof(e):
    """The error before each purchase of a user: one sort by user and time instead of a join."""
    before = F.last(F.when(F.col("event_type") == "error", F.col("event_id")), ignorenulls=True).over(Window.partitionBy("user_id").orderBy("ts", "event_id").rowsBetween(Window.unboundedPreceding, -1))
    return e.withColumn("error_before", before).where("event_type = 'purchase'").select("event_id", "error_before")


_simple("rel_join_asof", "SELECT event_id, error_before FROM (SELECT *, last_value(CASE WHEN event_type = 'error' THEN event_id END IGNORE NULLS) OVER (PARTITION BY user_id ORDER BY ts, event_id ROWS BETWEEN UNBOUNDED PRECEDING AND 1 PRECEDING) AS error_before FROM events) WHERE event_type = 'purchase'", _asof, "events")

_simple("rel_agg_partial", "SELECT l_returnflag, l_linestatus, count(*) AS n, round(sum(l_quantity), 2) AS q, round(avg(l_extendedprice), 4) AS p FROM lineitem GROUP BY l_returnflag, l_linestatus", lambda li: li.groupBy("l_returnflag", "l_linestatus").agg(F.count("*").alias("n"), F.round(F.sum("l_quantity"), 2).alias("q"), F.round(F.avg("l_extendedprice"), 4).alias("p")), "lineitem")
_simple("rel_agg_distinct", "SELECT l_returnflag, count(DISTINCT l_partkey) AS n FROM lineitem GROUP BY l_returnflag", lambda li: li.groupBy("l_returnflag").agg(F.count_distinct("l_partkey").alias("n")), "lineitem")
for _name, _sql, _call in (("rollup", "ROLLUP (o_orderstatus, o_orderpriority)", lambda o: o.rollup("o_orderstatus", "o_orderpriority")), ("cube", "CUBE (o_orderstatus, o_orderpriority)", lambda o: o.cube("o_orderstatus", "o_orderpriority"))):
    _simple(f"rel_agg_{_name}", f"SELECT o_orderstatus, o_orderpriority, count(*) AS n FROM orders GROUP BY {_sql}", lambda o, call=_call: call(o).agg(F.count("*").alias("n")), "orders")
_simple("rel_agg_grouping_sets", "SELECT o_orderstatus, o_orderpriority, count(*) AS n FROM orders GROUP BY GROUPING SETS ((o_orderstatus), (o_orderpriority))", lambda o: o.groupingSets([["o_orderstatus"], ["o_orderpriority"]], "o_orderstatus", "o_orderpriority").agg(F.count("*").alias("n")), "orders")
_simple("rel_agg_percentile", "SELECT o_orderstatus, round(quantile_cont(o_totalprice, 0.9), 4) AS p90, round(median(o_totalprice), 4) AS p50 FROM orders GROUP BY o_orderstatus", lambda o: o.groupBy("o_orderstatus").agg(F.round(F.expr("percentile(o_totalprice, 0.9)"), 4).alias("p90"), F.round(F.median("o_totalprice"), 4).alias("p50")), "orders")
_simple("rel_agg_mode", "SELECT o_orderpriority, n FROM (SELECT o_orderpriority, count(*) AS n FROM orders GROUP BY 1) ORDER BY n DESC, o_orderpriority LIMIT 1", lambda o: o.groupBy("o_orderpriority").agg(F.count("*").alias("n")).orderBy(F.desc("n"), "o_orderpriority").limit(1), "orders")

_simple("rel_agg_listagg", "SELECT n_regionkey, string_agg(n_name, ',' ORDER BY n_name) AS names FROM nation GROUP BY n_regionkey", lambda n: n.groupBy("n_regionkey").agg(F.expr("listagg(n_name, ',') within group (order by n_name)").alias("names")), "nation")
_simple(
    "rel_agg_approx", "SELECT l_returnflag, count(*) AS n, true AS distinct_near, true AS median_near FROM lineitem GROUP BY l_returnflag",
    lambda li: li.groupBy("l_returnflag").agg(
        F.count("*").alias("n"), (F.abs(F.approx_count_distinct("l_partkey", 0.02) / F.count_distinct("l_partkey") - 1) < 0.1).alias("distinct_near"),
        (F.abs(F.percentile_approx("l_extendedprice", 0.5, 10000) / F.median("l_extendedprice") - 1) < 0.01).alias("median_near"),
    ), "lineitem",
)

_w = lambda: Window.partitionBy("event_type").orderBy("value", "event_id")
_win = lambda sql: f"SELECT event_id, {sql} OVER (PARTITION BY event_type ORDER BY value, event_id) AS x FROM events"
_simple("rel_win_rank", _win("rank()"), lambda e: e.select("event_id", F.rank().over(_w()).cast("long").alias("x")), "events")
_simple("rel_win_lag", _win("lag(event_id)"), lambda e: e.select("event_id", F.lag("event_id").over(_w()).alias("x")), "events")
_simple("rel_win_ntile", _win("ntile(4)"), lambda e: e.select("event_id", F.ntile(4).over(_w()).cast("long").alias("x")), "events")
_simple("rel_win_rows_frame", "SELECT event_id, CAST(sum(user_id) OVER (PARTITION BY event_type ORDER BY event_id ROWS BETWEEN 3 PRECEDING AND CURRENT ROW) AS bigint) AS x FROM events", lambda e: e.select("event_id", F.sum("user_id").over(Window.partitionBy("event_type").orderBy("event_id").rowsBetween(-3, 0)).alias("x")), "events")
_simple("rel_win_range_frame", "SELECT event_id, count(*) OVER (PARTITION BY event_type ORDER BY event_id RANGE BETWEEN 10 PRECEDING AND CURRENT ROW) AS x FROM events", lambda e: e.select("event_id", F.count("*").over(Window.partitionBy("event_type").orderBy("event_id").rangeBetween(-10, 0)).alias("x")), "events")
_simple("rel_topk", "SELECT o_orderkey, o_totalprice FROM orders ORDER BY o_totalprice DESC, o_orderkey LIMIT 10", lambda o: o.orderBy(F.desc("o_totalprice"), "o_orderkey").limit(10).select("o_orderkey", "o_totalprice"), "orders")
_simple("rel_topk_group", "SELECT o_orderstatus, o_orderkey FROM (SELECT *, row_number() OVER (PARTITION BY o_orderstatus ORDER BY o_totalprice DESC, o_orderkey) AS r FROM orders) WHERE r <= 3", lambda o: o.withColumn("r", F.row_number().over(Window.partitionBy("o_orderstatus").orderBy(F.desc("o_totalprice"), "o_orderkey"))).where("r <= 3").select("o_orderstatus", "o_orderkey"), "orders")

for _name, _sql, _call in (("union_all", "UNION ALL", "unionAll"), ("union", "UNION", None), ("intersect", "INTERSECT", "intersect"), ("except", "EXCEPT", "subtract"), ("except_all", "EXCEPT ALL", "exceptAll")):

    def _set(c, s, call=_call):
        a, b = c.select(F.col("c_nationkey").alias("k")), s.where("s_suppkey < 5").select(F.col("s_nationkey").alias("k"))
        return getattr(a, call)(b) if call else a.union(b).distinct()

    _simple(f"rel_set_{_name}", f"SELECT c_nationkey AS k FROM customer {_sql} SELECT s_nationkey FROM supplier WHERE s_suppkey < 5", _set, "customer", "supplier")

_simple("rel_fn_string", "SELECT p_partkey, upper(p_name) AS u, length(p_name) AS n, substr(p_name, 2, 3) AS s, split_part(p_name, ' ', 2) AS w, lpad(p_brand, 10, '*') AS l, reverse(p_brand) AS r, levenshtein(p_brand, 'Brand#1') AS d, md5(p_name) AS m, translate(p_name, 'aeiou', '12345') AS t FROM part", lambda p: p.select("p_partkey", F.upper("p_name").alias("u"), F.length("p_name").cast("long").alias("n"), F.substring("p_name", 2, 3).alias("s"), F.split_part("p_name", F.lit(" "), F.lit(2)).alias("w"), F.lpad("p_brand", 10, "*").alias("l"), F.reverse("p_brand").alias("r"), F.levenshtein("p_brand", F.lit("Brand#1")).cast("long").alias("d"), F.md5("p_name").alias("m"), F.translate("p_name", "aeiou", "12345").alias("t")), "part")
_simple("rel_fn_date", "SELECT o_orderkey, extract(year FROM o_orderdate) AS y, extract(month FROM o_orderdate) AS m, date_diff('day', DATE '1992-01-01', CAST(o_orderdate AS date)) AS d, CAST(date_trunc('month', o_orderdate) AS date) AS f FROM orders", lambda o: o.select("o_orderkey", F.year("o_orderdate").cast("long").alias("y"), F.month("o_orderdate").cast("long").alias("m"), F.datediff(F.to_date("o_orderdate"), F.lit("1992-01-01").cast("date")).cast("long").alias("d"), F.trunc("o_orderdate", "month").alias("f")), "orders")
_simple("rel_fn_math", "SELECT s_suppkey, round(abs(s_acctbal), 2) AS a, round(sqrt(abs(s_acctbal)), 6) AS s, CAST(floor(s_acctbal / 100) AS bigint) AS f, round(log2(1 + abs(s_acctbal)), 6) AS l FROM supplier", lambda s: s.select("s_suppkey", F.round(F.abs("s_acctbal"), 2).alias("a"), F.round(F.sqrt(F.abs("s_acctbal")), 6).alias("s"), F.floor(F.col("s_acctbal") / 100).alias("f"), F.round(F.log2(1 + F.abs("s_acctbal")), 6).alias("l")), "supplier")
_simple("rel_fn_array", "SELECT vec_id, len(embedding) AS n, round(list_sum(list_transform(embedding, lambda x: x::double * x::double)), 3) AS sq FROM embeddings", lambda e: e.select("vec_id", F.size("embedding").cast("long").alias("n"), F.round(F.aggregate("embedding", F.lit(0.0), lambda a, x: a + x.cast("double") * x.cast("double")), 3).alias("sq")), "embeddings")
_simple("rel_fn_map", "SELECT o_custkey, CAST(sum(CASE WHEN o_orderstatus = 'F' THEN 1 ELSE 0 END) AS bigint) AS n_f FROM orders GROUP BY o_custkey", lambda o: o.groupBy("o_custkey", "o_orderstatus").agg(F.count("*").alias("n")).groupBy("o_custkey").agg(F.map_from_entries(F.collect_list(F.struct("o_orderstatus", "n"))).alias("m")).select("o_custkey", F.coalesce(F.try_element_at("m", F.lit("F")), F.lit(0)).alias("n_f")), "orders")
_simple("rel_fn_json", "SELECT event_id, CAST(json_extract(props, '$.k') AS bigint) + 1 AS k1 FROM events", lambda e: e.select("event_id", (F.get_json_object("props", "$.k").cast("long") + 1).alias("k1")), "events")


# --- user-defined aggregates and tables ---


@query("SELECT p_brand, round(CASE WHEN avg(p_retailprice) <> 0 THEN stddev_samp(p_retailprice) / avg(p_retailprice) END, 6) AS variation FROM part GROUP BY p_brand")
def udaf_custom_stats(spark, sf_dir):
    def variation(x: pd.Series) -> float:
        return float(x.std() / x.mean()) if x.mean() else None

    return table(spark, sf_dir, "part").groupBy("p_brand").agg(F.round(F.pandas_udf(variation, "double")("p_retailprice"), 6).alias("variation"))


@query("SELECT strftime(o_orderdate, '%Y/%m/%d') AS value, CAST(9 AS bigint) AS n, count(*) AS n_rows FROM orders GROUP BY 1")
def udtf_enumerate(spark, sf_dir):
    """Structures of each order date as a table function, called once a date."""
    from ..functions.domains import DomainLibrary

    class Enumerate:
        def eval(self, value: str):
            for names in sorted(S.enumerate_structures(value, DomainLibrary.default())):
                yield (" ".join(names),)

    dates = table(spark, sf_dir, "orders").groupBy(F.date_format("o_orderdate", "yyyy/MM/dd").alias("value")).agg(F.count("*").alias("n_rows"))
    found = dates.lateralJoin(F.udtf(Enumerate, returnType="structure string")(F.col("value").outer()))
    return found.groupBy("value", "n_rows").agg(F.count("*").alias("n")).select("value", "n", "n_rows")


# --- streams: run to their end, they equal the batch ---


def _stream(spark, sf_dir):
    return streaming.file_stream(spark, f"{sf_dir}/events.parquet").withColumn("ts", F.col("ts").cast("timestamp"))


def _as_batch(df, column):
    return df.withColumn(column, F.col(column).cast("timestamp_ntz"))


@query("SELECT date_trunc('hour', ts) AS window_start, event_type, count(*) AS n_rows FROM events GROUP BY 1, 2")
def stream_tumbling(spark, sf_dir):
    return _as_batch(streaming.drained(streaming.windowed_counts(_stream(spark, sf_dir), "ts", "1 hour", by=["event_type"]), "complete"), "window_start")


@query("SELECT w AS window_start, count(*) AS n_rows FROM (SELECT unnest([date_trunc('hour', ts), date_trunc('hour', ts) - INTERVAL 1 HOUR]) AS w FROM events) GROUP BY w")
def stream_sliding(spark, sf_dir):
    return _as_batch(streaming.drained(streaming.windowed_counts(_stream(spark, sf_dir), "ts", "2 hours", "1 hour"), "complete"), "window_start")


@query("""WITH s AS (SELECT user_id, ts, CASE WHEN ts >= lag(ts) OVER (PARTITION BY user_id ORDER BY ts) + INTERVAL 30 MINUTE OR lag(ts) OVER (PARTITION BY user_id ORDER BY ts) IS NULL THEN 1 ELSE 0 END AS b FROM events),
    g AS (SELECT user_id, ts, sum(b) OVER (PARTITION BY user_id ORDER BY ts ROWS UNBOUNDED PRECEDING) AS n FROM s) SELECT user_id, min(ts) AS session_start, count(*) AS n_rows FROM g GROUP BY user_id, n""")
def stream_session(spark, sf_dir):
    return _as_batch(streaming.drained(streaming.session_counts(_stream(spark, sf_dir), "ts", "30 minutes", "user_id"), "complete"), "session_start")


@query("SELECT count(DISTINCT event_id) AS n FROM events")
def stream_dedup(spark, sf_dir):
    doubled = _stream(spark, sf_dir).withColumn("copy", F.explode(F.array(F.lit(1), F.lit(2)))).drop("copy")
    return streaming.drained(streaming.without_duplicates(doubled, "ts", ["event_id"])).agg(F.count("*").alias("n"))


@query("SELECT date_trunc('day', ts) AS window_start, event_type, count(value) AS n, round(avg(value), 6) AS mean, round(stddev_samp(value), 6) AS stddev FROM events GROUP BY 1, 2")
def stream_sigma(spark, sf_dir):
    out = streaming.drained(streaming.running_sigma(_stream(spark, sf_dir), "ts", "value", "1 day", ["event_type"]), "complete")
    return _as_batch(out, "window_start").select("window_start", "event_type", "n", F.round("mean", 6).alias("mean"), F.round("stddev", 6).alias("stddev"))


@query("SELECT event_id, regexp_replace(event_type, 'e', 'E', 'g') AS event_type FROM events WHERE value > 100")
def stream_pipeline(spark, sf_dir):
    steps = Pipeline((Select("value > 100", ("value",)), Format.regex("event_type", "e", "E")))
    return streaming.drained(streaming.transformed(_stream(spark, sf_dir), steps).select("event_id", "event_type"))


def _folder(spark, name):
    import uuid

    return f"{(spark.conf.get('spark.checkpoint.dir', None) or tempfile.mkdtemp(prefix='shapeclean-')).rstrip('/')}/{name}-{uuid.uuid4().hex}"


@query("""WITH s AS (SELECT avg(value) AS m, stddev_samp(value) AS s FROM events WHERE event_id % 2 = 0)
    SELECT event_id FROM events, s WHERE event_id % 2 = 1 AND abs(value - m) > 2 * s""")
def stream_flags_by_earlier(spark, sf_dir):
    """Two micro-batches: the second is judged by the sums of the first, which a new handler reads from its folder, as after a restart."""
    events, sums, out = table(spark, sf_dir, "events").select("event_id", "value"), _folder(spark, "sums"), _folder(spark, "flags")
    found = lambda batch_id, rows: rows.write.mode("overwrite").parquet(f"{out}/{batch_id}")
    for batch in (0, 1):
        streaming.RunningSigma("value", found, sums)(events.where(F.col("event_id") % 2 == batch), batch)
    return spark.read.schema(events.schema).parquet(f"{out}/1").select("event_id")


@query("SELECT CASE WHEN ts >= m - INTERVAL 2 HOUR THEN 'in time' ELSE 'late' END AS part, count(*) AS n_rows FROM events, (SELECT max(ts) AS m FROM events) GROUP BY 1")
def stream_late_rows(spark, sf_dir):
    """Rows older than the bound go to the quarantine, and none is lost."""
    last = table(spark, sf_dir, "events").agg(F.max(F.col("ts").cast("timestamp"))).first()[0]
    in_time, late = streaming.split_late(_stream(spark, sf_dir), "ts", F.lit(last))
    parts = [streaming.drained(rows.select("event_id")).agg(F.lit(name).alias("part"), F.count("*").alias("n_rows")) for name, rows in (("in time", in_time), ("late", late))]
    return parts[0].unionByName(parts[1])


@query("SELECT 'CapWord Punctuation Integer' AS structure, count(*) AS n, CAST(1 AS double) AS recall FROM part WHERE regexp_matches(p_brand, '^[A-Z][a-z]*[^A-Za-z0-9]+-?[0-9]+$')")
def stream_inference(spark, sf_dir):
    """The structure of a column of a stream, from the counts of its shapes."""
    from ..functions.domains import DomainLibrary

    part = streaming.file_stream(spark, f"{sf_dir}/part.parquet")
    shapes = streaming.drained(streaming.shape_counts(part, "p_brand"), "complete")
    found = S.infer_from_profile(shapes, DomainLibrary.default())
    return spark.createDataFrame([(" ".join(found.structure.names), found.score.n, found.score.recall)], "structure string, n long, recall double")


# --- sources and sinks ---


@query("""SELECT 'clean' AS part, count(*) AS n_rows, NULL AS kinds FROM flights_like WHERE regexp_matches(source, '^[A-Z]{3}$') AND flight_id % 307 <> 11
    UNION ALL SELECT 'rejected', count(*), kinds FROM (SELECT array_to_string(list_sort(list_filter([CASE WHEN NOT regexp_matches(source, '^[A-Z]{3}$') THEN 'structure' END, CASE WHEN flight_id % 307 = 11 THEN 'time' END], lambda x: x IS NOT NULL)), ',') AS kinds FROM flights_like) WHERE kinds <> '' GROUP BY kinds""", "flights_like")
def sink_clean_and_rejected(spark, sf_dir):
    """Rows without anomalies in one folder, the others with their kinds in another."""
    from ..operators.detect import audit
    from ..sources import fixture, write_clean_and_rejected
    from .detection import flight_checks

    flights, folder = fixture(spark, sf_dir, "flights_like"), _folder(spark, "sink")
    write_clean_and_rejected(flights, audit(flights, "flight_id", flight_checks(flights)), "flight_id", folder)
    clean = spark.read.parquet(f"{folder}/clean").agg(F.lit("clean").alias("part"), F.count("*").alias("n_rows"), F.lit(None).cast("string").alias("kinds"))
    rejected = spark.read.parquet(f"{folder}/rejected").groupBy(F.array_join("kinds", ",").alias("kinds")).agg(F.count("*").alias("n_rows"))
    return clean.unionByName(rejected.withColumn("part", F.lit("rejected")))


@query("""SELECT 'part' AS "table", 'p_brand' AS "column", 'CapWord(''Brand'') Punctuation(''#'') Integer' AS structure""")
def sink_catalog(spark, sf_dir):
    """Inferred structures kept as a table."""
    from ..functions.domains import DomainLibrary
    from ..sources.tables import write_catalog

    folder = _folder(spark, "catalog")
    write_catalog(spark, S.infer_all(table(spark, sf_dir, "part"), ["p_brand"], DomainLibrary.default(), "p_partkey"), "part", folder)
    return spark.read.parquet(folder).select("table", "column", F.expr("regexp_replace(structure, 'Integer[(]len [0-9]+[)]', 'Integer')").alias("structure"))


@query("SELECT n_name AS name, n_regionkey AS region, NULL AS balance FROM nation UNION ALL SELECT s_name, NULL, round(s_acctbal, 2) FROM supplier")
def source_union(spark, sf_dir):
    """Sources with other columns as one stream of rows."""
    from ..sources import union_of

    nations = table(spark, sf_dir, "nation").select(F.col("n_name").alias("name"), F.col("n_regionkey").alias("region"))
    return union_of(nations, table(spark, sf_dir, "supplier").select(F.col("s_name").alias("name"), F.round("s_acctbal", 2).alias("balance")))


def _roundtrip(kind):
    def run(spark, sf_dir):
        nation = table(spark, sf_dir, "nation")
        base = spark.conf.get("spark.checkpoint.dir", None) or tempfile.mkdtemp(prefix="shapeclean-io-")
        import json
        import uuid

        path = f"{base.rstrip('/')}/io-{uuid.uuid4().hex}"
        data = nation.select(F.to_json(F.struct(*nation.columns)).alias("value")) if kind == "text" else nation
        data.write.format(kind).option("header", "true").save(path) if kind == "csv" else data.write.format(kind).save(path)
        spec = {"format": kind, "delimiter": ",", "header": True} | ({} if kind == "text" else {"schema": json.loads(nation.schema.json())})
        back = read_source(spark, path, json.dumps(spec))
        if kind == "text":
            back = back.select(F.from_json("value", nation.schema).alias("x")).select("x.*")
        return nation.exceptAll(back).unionAll(back.exceptAll(nation)).agg(F.count("*").alias("n_different"))

    run.__name__ = f"io_{kind}_roundtrip"
    return run


for _kind in ("csv", "json", "text", "orc"):
    query("SELECT CAST(0 AS bigint) AS n_different")(_roundtrip(_kind))
