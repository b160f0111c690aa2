"""One registered query for each operator, source, sink and function around the methods, with its SQL."""

from __future__ import annotations

import uuid
from collections.abc import Callable

from pyspark.sql import DataFrame, Observation, SparkSession, Window
from pyspark.sql import functions as F

from ..functions.sqlapi import cosine_udf, register
from ..functions.text import tokenize
from ..operators.ops import asof_join, broadcast_join, cosine, drop_copies, interval_join, range_join, salted_sum, sample_docs, sample_strata
from ..operators.tree import to_json
from ..sources import io
from ..sources.io import load, scratch_dir
from . import oracle
from ..streaming.streams import dedup_stream, drift, events_stream, late_rows, run_to_files, run_to_last, run_to_table, running_sums, stream_interval_join, upsert, window_counts

Query = Callable[[SparkSession, str], DataFrame]
QUERIES: dict[str, Query] = {}
SQL: dict[str, str] = {}


def query(name: str, sql: str | None = None) -> Callable[[Query], Query]:
    def put(f: Query) -> Query:
        QUERIES[name] = f
        if sql is not None:
            SQL[name] = sql
        return f

    return put


def _scratch(spark: SparkSession) -> str:
    return f"{scratch_dir(spark)}/op-{uuid.uuid4().hex}"


# Sources and sinks


@query("scan_parquet", "SELECT n_nationkey, n_name FROM nation WHERE n_nationkey < 10")
def scan_parquet(spark: SparkSession, sf_dir: str) -> DataFrame:
    return load(spark, sf_dir, "nation", "n_nationkey int, n_name string").where("n_nationkey < 10")


def _round_trip(fmt: str) -> Query:
    def run(spark: SparkSession, sf_dir: str) -> DataFrame:
        nation = load(spark, sf_dir, "nation")
        path = _scratch(spark)
        nation.write.format(fmt).options(**({"header": "true"} if fmt == "csv" else {})).save(path)
        return io.read(spark, path, fmt, nation.schema, **({"header": "true"} if fmt == "csv" else {}))

    return run


for _f in ("csv", "json", "orc"):
    query(f"round_trip_{_f}", "SELECT * FROM nation")(_round_trip(_f))


@query("round_trip_text", "SELECT n_name AS value FROM nation")
def round_trip_text(spark: SparkSession, sf_dir: str) -> DataFrame:
    path = _scratch(spark)
    load(spark, sf_dir, "nation").select(F.col("n_name").alias("value")).write.text(path)
    return io.read(spark, path, "text")


@query("rows_in_memory", "SELECT k, v, count(*) AS n, round(sum(l_quantity), 4) AS quantity FROM lineitem JOIN (VALUES ('R', 'returned'), ('A', 'accepted'), ('N', 'none yet')) AS t(k, v) ON l_returnflag = k GROUP BY 1, 2")
def rows_in_memory(spark: SparkSession, sf_dir: str) -> DataFrame:
    """Rows of the program give names to the flags of a table."""
    names = io.from_rows(spark, [("R", "returned"), ("A", "accepted"), ("N", "none yet")], "k string, v string")
    lines = load(spark, sf_dir, "lineitem").select(F.col("l_returnflag").alias("k"), "l_quantity")
    return lines.join(F.broadcast(names), "k").groupBy("k", "v").agg(F.count(F.lit(1)).alias("n"), F.round(F.sum("l_quantity"), 4).alias("quantity"))


@query("sink_partitioned", "SELECT o_orderstatus, count(*) AS n FROM orders GROUP BY 1")
def sink_partitioned(spark: SparkSession, sf_dir: str) -> DataFrame:
    path = _scratch(spark)
    orders = load(spark, sf_dir, "orders").select("o_orderkey", "o_orderstatus")
    io.save(orders, path, ("o_orderstatus",))
    io.save(orders.where("o_orderstatus = 'F'"), path, ("o_orderstatus",))
    return spark.read.parquet(path).groupBy("o_orderstatus").agg(F.count(F.lit(1)).alias("n"))


@query("sink_bucketed", "SELECT c_custkey, count(o_orderkey) AS n FROM customer LEFT JOIN orders ON c_custkey = o_custkey GROUP BY 1")
def sink_bucketed(spark: SparkSession, sf_dir: str) -> DataFrame:
    a, b = (f"b_{uuid.uuid4().hex}" for _ in range(2))
    io.save_bucketed(load(spark, sf_dir, "customer").select("c_custkey"), a, "c_custkey", 4)
    io.save_bucketed(load(spark, sf_dir, "orders").select("o_orderkey", F.col("o_custkey").alias("c_custkey")), b, "c_custkey", 4)
    return spark.table(a).join(spark.table(b), "c_custkey", "left").groupBy("c_custkey").agg(F.count("o_orderkey").alias("n"))


# Projection, filters, joins


@query("filters", "SELECT o_orderkey, CASE WHEN o_totalprice > 200000 THEN 'high' WHEN o_totalprice > 100000 THEN 'mid' ELSE 'low' END AS band FROM orders WHERE o_totalprice BETWEEN 50000 AND 300000 AND o_orderstatus IN ('F', 'O') AND o_orderpriority LIKE '%-%' AND regexp_matches(o_orderpriority, '^[1-3]') AND o_custkey IS NOT DISTINCT FROM o_custkey")
def filters(spark: SparkSession, sf_dir: str) -> DataFrame:
    o = load(spark, sf_dir, "orders")
    kept = o.where(F.col("o_totalprice").between(50000, 300000) & F.col("o_orderstatus").isin("F", "O") & F.col("o_orderpriority").like("%-%") & F.col("o_orderpriority").rlike("^[1-3]") & F.col("o_custkey").eqNullSafe(F.col("o_custkey")))
    return kept.select("o_orderkey", F.when(F.col("o_totalprice") > 200000, "high").when(F.col("o_totalprice") > 100000, "mid").otherwise("low").alias("band"))


_JOIN_SQL = "SELECT o_orderpriority, count(*) AS n, round(sum(l_quantity), 4) AS quantity FROM lineitem JOIN orders ON l_orderkey = o_orderkey GROUP BY 1"


def _hinted(hint: str) -> Query:
    def run(spark: SparkSession, sf_dir: str) -> DataFrame:
        lines, orders = load(spark, sf_dir, "lineitem").select("l_orderkey", "l_quantity"), load(spark, sf_dir, "orders").select("o_orderkey", "o_orderpriority")
        on = lines["l_orderkey"] == orders["o_orderkey"]
        joined = broadcast_join(lines, orders, on) if hint == "broadcast" else lines.join(orders.hint(hint), on)
        return joined.groupBy("o_orderpriority").agg(F.count(F.lit(1)).alias("n"), F.round(F.sum("l_quantity"), 4).alias("quantity"))

    return run


for _h in ("broadcast", "merge", "shuffle_hash"):
    query(f"join_{_h}", _JOIN_SQL)(_hinted(_h))


def _outer(how: str) -> Query:
    def run(spark: SparkSession, sf_dir: str) -> DataFrame:
        docs, labels = load(spark, sf_dir, "documents").select("doc_id", "lang").where("lang <> 'en'"), load(spark, sf_dir, "labels").select("doc_id", "quality")
        return docs.join(labels, "doc_id", how)  # either side has rows without a partner

    return run


for _how in ("left", "right", "full"):
    query(f"join_{_how}", f"SELECT doc_id, lang, quality FROM (SELECT doc_id, lang FROM documents WHERE lang <> 'en') d {_how.upper()} JOIN (SELECT doc_id, quality FROM labels) l USING (doc_id)")(_outer(_how))


@query("join_semi", "SELECT doc_id, lang FROM documents WHERE doc_id IN (SELECT doc_id FROM labels WHERE quality = 1)")
def join_semi(spark: SparkSession, sf_dir: str) -> DataFrame:
    return load(spark, sf_dir, "documents").select("doc_id", "lang").join(load(spark, sf_dir, "labels").where("quality = 1"), "doc_id", "left_semi")


@query("join_anti", "SELECT doc_id, lang FROM documents WHERE doc_id NOT IN (SELECT doc_id FROM labels)")
def join_anti(spark: SparkSession, sf_dir: str) -> DataFrame:
    return load(spark, sf_dir, "documents").select("doc_id", "lang").join(load(spark, sf_dir, "labels"), "doc_id", "left_anti")


@query("join_theta", "SELECT a.n_nationkey AS i, b.n_nationkey AS j FROM nation a JOIN nation b ON a.n_regionkey = b.n_regionkey AND a.n_nationkey < b.n_nationkey")
def join_theta(spark: SparkSession, sf_dir: str) -> DataFrame:
    n = load(spark, sf_dir, "nation")
    a, b = n.select(F.col("n_nationkey").alias("i"), "n_regionkey"), n.select(F.col("n_nationkey").alias("j"), "n_regionkey")
    return a.join(b, "n_regionkey").where("i < j").select("i", "j")


@query("join_range", "SELECT o_orderkey, b AS band FROM orders JOIN (SELECT range AS b, range * 50000.0 AS lo, (range + 1) * 50000.0 AS hi FROM range(0, 20)) ON o_totalprice >= lo AND o_totalprice < hi")
def join_range(spark: SparkSession, sf_dir: str) -> DataFrame:
    bands = spark.range(20).select(F.col("id").alias("band"), (F.col("id") * 50000.0).alias("lo"), ((F.col("id") + 1) * 50000.0).alias("hi"))
    return range_join(load(spark, sf_dir, "orders").select("o_orderkey", "o_totalprice"), bands, "o_totalprice", "lo", "hi", 50000.0).select("o_orderkey", "band")


@query("join_interval", "SELECT a.event_id AS click, b.event_id AS purchase FROM events a JOIN events b ON a.user_id = b.user_id AND b.ts >= a.ts AND b.ts <= a.ts + INTERVAL 3600 SECOND WHERE a.event_type = 'click' AND b.event_type = 'purchase'")
def join_interval(spark: SparkSession, sf_dir: str) -> DataFrame:
    e = load(spark, sf_dir, "events").withColumn("ts", F.col("ts").cast("timestamp"))
    a = e.where("event_type = 'click'").select("user_id", F.col("event_id").alias("click"), F.col("ts").alias("t0"))
    b = e.where("event_type = 'purchase'").select("user_id", F.col("event_id").alias("purchase"), F.col("ts").alias("t1"))
    return interval_join(a, b, "user_id", "t0", "t1", 3600).select("click", "purchase")


@query("join_asof", "SELECT p.event_id, v.event_id AS asof FROM (SELECT * FROM events WHERE event_type = 'purchase') p ASOF LEFT JOIN (SELECT user_id, ts, max(event_id) AS event_id FROM events WHERE event_type = 'view' GROUP BY 1, 2) v ON p.user_id = v.user_id AND p.ts >= v.ts")
def join_asof(spark: SparkSession, sf_dir: str) -> DataFrame:
    e = load(spark, sf_dir, "events")
    views = e.where("event_type = 'view'").groupBy("user_id", "ts").agg(F.max("event_id").alias("event_id"))
    return asof_join(e.where("event_type = 'purchase'").select("event_id", "user_id", "ts"), views, "user_id", "ts", "event_id").select("event_id", "asof")


# Aggregates


@query("agg_hash", "SELECT l_returnflag, count(*) AS n, round(sum(l_extendedprice), 2) AS total, round(avg(l_discount), 6) AS mean, min(l_quantity) AS low, max(l_quantity) AS high, round(stddev_samp(l_quantity), 6) AS dev FROM lineitem GROUP BY 1")
def agg_hash(spark: SparkSession, sf_dir: str) -> DataFrame:
    return load(spark, sf_dir, "lineitem").groupBy("l_returnflag").agg(F.count(F.lit(1)).alias("n"), F.round(F.sum("l_extendedprice"), 2).alias("total"), F.round(F.avg("l_discount"), 6).alias("mean"), F.min("l_quantity").alias("low"), F.max("l_quantity").alias("high"), F.round(F.stddev_samp("l_quantity"), 6).alias("dev"))


@query("agg_collect", "SELECT n_regionkey, string_agg(n_name, ',' ORDER BY n_name) AS names FROM nation GROUP BY 1")
def agg_collect(spark: SparkSession, sf_dir: str) -> DataFrame:
    return load(spark, sf_dir, "nation").groupBy("n_regionkey").agg(F.array_join(F.array_sort(F.collect_set("n_name")), ",").alias("names"))


@query("agg_distinct", "SELECT count(DISTINCT l_partkey) AS parts, count(DISTINCT l_suppkey) AS suppliers, true AS near FROM lineitem")
def agg_distinct(spark: SparkSession, sf_dir: str) -> DataFrame:
    exact = F.countDistinct("l_partkey")
    near = F.abs(F.approx_count_distinct("l_partkey", 0.02) - exact) <= 0.1 * exact
    sketch = F.abs(F.hll_sketch_estimate(F.hll_sketch_agg("l_partkey")) - exact) <= 0.1 * exact
    return load(spark, sf_dir, "lineitem").agg(exact.alias("parts"), F.countDistinct("l_suppkey").alias("suppliers"), (near & sketch).alias("near"))


_LABELLED = "(SELECT lang, quality, toxic FROM documents JOIN labels USING (doc_id))"


def _labelled(spark: SparkSession, sf_dir: str) -> DataFrame:
    return load(spark, sf_dir, "documents").select("doc_id", "lang").join(load(spark, sf_dir, "labels"), "doc_id")


@query("agg_cube", f"SELECT lang, quality, grouping(lang) * 2 + grouping(quality) AS level, count(*) AS n FROM {_LABELLED} GROUP BY CUBE (lang, quality)")
def agg_cube(spark: SparkSession, sf_dir: str) -> DataFrame:
    return _labelled(spark, sf_dir).cube("lang", "quality").agg(F.grouping_id().alias("level"), F.count(F.lit(1)).alias("n"))


@query("agg_rollup", f"SELECT lang, toxic, count(*) AS n FROM {_LABELLED} GROUP BY ROLLUP (lang, toxic)")
def agg_rollup(spark: SparkSession, sf_dir: str) -> DataFrame:
    return _labelled(spark, sf_dir).rollup("lang", "toxic").agg(F.count(F.lit(1)).alias("n"))


@query("agg_grouping_sets", f"SELECT lang, quality, toxic, count(*) AS n FROM {_LABELLED} GROUP BY GROUPING SETS ((lang, quality), (toxic), ())")
def agg_grouping_sets(spark: SparkSession, sf_dir: str) -> DataFrame:
    name = f"l_{uuid.uuid4().hex}"
    _labelled(spark, sf_dir).createOrReplaceTempView(name)
    return spark.sql(f"SELECT lang, quality, toxic, count(*) AS n FROM {name} GROUP BY GROUPING SETS ((lang, quality), (toxic), ())")


@query("unpivot", "SELECT source, lang, count(*) AS n FROM documents GROUP BY 1, 2")
def unpivot(spark: SparkSession, sf_dir: str) -> DataFrame:
    wide = load(spark, sf_dir, "documents").groupBy("source").pivot("lang", ["de", "en", "es", "fr"]).count()
    return wide.unpivot("source", ["de", "en", "es", "fr"], "lang", "n").where("n is not null")


@query("agg_percentile", "SELECT o_orderstatus, round(quantile_cont(o_totalprice, 0.5), 4) AS median, arg_max(o_orderkey, o_totalprice) AS top, arg_min(o_orderkey, o_totalprice) AS low FROM orders GROUP BY 1")
def agg_percentile(spark: SparkSession, sf_dir: str) -> DataFrame:
    return load(spark, sf_dir, "orders").groupBy("o_orderstatus").agg(F.round(F.percentile("o_totalprice", F.lit(0.5)), 4).alias("median"), F.max_by("o_orderkey", "o_totalprice").alias("top"), F.min_by("o_orderkey", "o_totalprice").alias("low"))


# Windows, sorting, sets


@query("window_ranks", "SELECT n_nationkey, row_number() OVER w AS rn, rank() OVER v AS rk, dense_rank() OVER v AS dr, round(percent_rank() OVER v, 6) AS pr, round(cume_dist() OVER v, 6) AS cd, ntile(4) OVER w AS nt FROM nation WINDOW w AS (ORDER BY n_regionkey, n_nationkey), v AS (ORDER BY n_regionkey)")
def window_ranks(spark: SparkSession, sf_dir: str) -> DataFrame:
    w, v = Window.orderBy("n_regionkey", "n_nationkey"), Window.orderBy("n_regionkey")
    return load(spark, sf_dir, "nation").select("n_nationkey", F.row_number().over(w).alias("rn"), F.rank().over(v).alias("rk"), F.dense_rank().over(v).alias("dr"), F.round(F.percent_rank().over(v), 6).alias("pr"), F.round(F.cume_dist().over(v), 6).alias("cd"), F.ntile(4).over(w).alias("nt"))


@query("window_offsets", "SELECT o_orderkey, lag(o_orderkey) OVER w AS prev, lead(o_orderkey, 2) OVER w AS next2, first_value(o_orderkey) OVER w AS head, nth_value(o_orderkey, 2) OVER w AS second FROM orders WINDOW w AS (PARTITION BY o_custkey ORDER BY o_orderdate, o_orderkey)")
def window_offsets(spark: SparkSession, sf_dir: str) -> DataFrame:
    w = Window.partitionBy("o_custkey").orderBy("o_orderdate", "o_orderkey")
    return load(spark, sf_dir, "orders").select("o_orderkey", F.lag("o_orderkey").over(w).alias("prev"), F.lead("o_orderkey", 2).over(w).alias("next2"), F.first("o_orderkey").over(w).alias("head"), F.nth_value("o_orderkey", 2).over(w).alias("second"))


@query("window_frames", "SELECT o_orderkey, round(sum(o_totalprice) OVER (w ROWS UNBOUNDED PRECEDING), 2) AS running, round(avg(o_totalprice) OVER (w ROWS BETWEEN 1 PRECEDING AND 1 FOLLOWING), 4) AS centred, count(*) OVER (PARTITION BY o_custkey ORDER BY epoch(o_orderdate) RANGE BETWEEN 604800 PRECEDING AND CURRENT ROW) AS week FROM orders WINDOW w AS (PARTITION BY o_custkey ORDER BY o_orderdate, o_orderkey)")
def window_frames(spark: SparkSession, sf_dir: str) -> DataFrame:
    o = load(spark, sf_dir, "orders").withColumn("_t", F.unix_timestamp(F.col("o_orderdate").cast("timestamp")))
    w = Window.partitionBy("o_custkey").orderBy("o_orderdate", "o_orderkey")
    week = Window.partitionBy("o_custkey").orderBy("_t").rangeBetween(-604800, 0)
    return o.select("o_orderkey", F.round(F.sum("o_totalprice").over(w.rowsBetween(Window.unboundedPreceding, 0)), 2).alias("running"), F.round(F.avg("o_totalprice").over(w.rowsBetween(-1, 1)), 4).alias("centred"), F.count(F.lit(1)).over(week).alias("week"))


@query("sort_total", "SELECT * FROM (SELECT row_number() OVER (ORDER BY quality DESC NULLS LAST, doc_id) AS place, doc_id FROM documents LEFT JOIN labels USING (doc_id)) WHERE place <= 50")
def sort_total(spark: SparkSession, sf_dir: str) -> DataFrame:
    joined = load(spark, sf_dir, "documents").select("doc_id").join(load(spark, sf_dir, "labels"), "doc_id", "left").orderBy(F.desc_nulls_last("quality"), "doc_id").limit(50)
    return joined.select(F.row_number().over(Window.orderBy(F.desc_nulls_last("quality"), "doc_id")).alias("place"), "doc_id")


@query("top_k", "SELECT o_orderkey FROM orders ORDER BY o_totalprice DESC, o_orderkey LIMIT 10 OFFSET 5")
def top_k(spark: SparkSession, sf_dir: str) -> DataFrame:
    return load(spark, sf_dir, "orders").orderBy(F.desc("o_totalprice"), "o_orderkey").offset(5).limit(10).select("o_orderkey")


@query("top_k_per_group", "SELECT o_custkey, o_orderkey FROM (SELECT o_custkey, o_orderkey, row_number() OVER (PARTITION BY o_custkey ORDER BY o_totalprice DESC, o_orderkey) AS k FROM orders) WHERE k <= 2")
def top_k_per_group(spark: SparkSession, sf_dir: str) -> DataFrame:
    at = F.row_number().over(Window.partitionBy("o_custkey").orderBy(F.desc("o_totalprice"), "o_orderkey"))
    return load(spark, sf_dir, "orders").withColumn("k", at).where("k <= 2").select("o_custkey", "o_orderkey")


_WORDS = "(SELECT DISTINCT unnest(regexp_split_to_array(lower(text), '[^\\p{L}]+')) AS word FROM documents WHERE lang = '%s')"


@query("set_operations", f"WITH a AS {_WORDS % 'de'}, b AS {_WORDS % 'fr'} SELECT 'both' AS kind, count(*) AS n FROM (SELECT * FROM a WHERE word <> '' INTERSECT SELECT * FROM b) UNION ALL SELECT 'first only', count(*) FROM (SELECT * FROM a WHERE word <> '' EXCEPT SELECT * FROM b) UNION ALL SELECT 'either', count(*) FROM (SELECT * FROM a WHERE word <> '' UNION SELECT * FROM b WHERE word <> '') UNION ALL SELECT 'all', (SELECT count(*) FROM a WHERE word <> '') + (SELECT count(*) FROM b WHERE word <> '')")
def set_operations(spark: SparkSession, sf_dir: str) -> DataFrame:
    docs = load(spark, sf_dir, "documents")
    a, b = (tokenize(docs.where(F.col("lang") == x)).select("word").distinct() for x in ("de", "fr"))
    kinds = {"both": a.intersect(b), "first only": a.subtract(b), "either": a.union(b).distinct(), "all": a.unionByName(b)}
    out = None
    for kind, rows in kinds.items():
        row = rows.agg(F.lit(kind).alias("kind"), F.count(F.lit(1)).alias("n"))
        out = row if out is None else out.union(row)
    return out


@query("set_all_forms", "SELECT 'except all' AS kind, count(*) AS n FROM (SELECT o_custkey FROM orders EXCEPT ALL SELECT c_custkey FROM customer) UNION ALL SELECT 'intersect all', count(*) FROM (SELECT o_custkey FROM orders INTERSECT ALL SELECT c_custkey FROM customer)")
def set_all_forms(spark: SparkSession, sf_dir: str) -> DataFrame:
    a, b = load(spark, sf_dir, "orders").select("o_custkey"), load(spark, sf_dir, "customer").select("c_custkey")
    return a.exceptAll(b).agg(F.lit("except all").alias("kind"), F.count(F.lit(1)).alias("n")).union(a.intersectAll(b).agg(F.lit("intersect all"), F.count(F.lit(1))))


# Functions


@query("strings", "SELECT p_partkey, upper(p_name) AS up, split_part(p_name, ' ', 1) AS adjective, regexp_extract(p_brand, '([0-9]+)', 1) AS number, replace(p_name, ' ', '_') AS joined, translate(p_brand, 'B', 'b') AS small, instr(p_name, ' ') AS at, lpad(p_size::VARCHAR, 3, '0') AS padded, length(p_name) AS len, levenshtein(p_name, p_brand) AS far FROM part")
def strings(spark: SparkSession, sf_dir: str) -> DataFrame:
    return load(spark, sf_dir, "part").select("p_partkey", F.upper("p_name").alias("up"), F.split_part("p_name", F.lit(" "), F.lit(1)).alias("adjective"), F.regexp_extract("p_brand", "([0-9]+)", 1).alias("number"), F.replace("p_name", F.lit(" "), F.lit("_")).alias("joined"), F.translate("p_brand", "B", "b").alias("small"), F.instr("p_name", " ").alias("at"), F.lpad(F.col("p_size").cast("string"), 3, "0").alias("padded"), F.length("p_name").alias("len"), F.levenshtein("p_name", "p_brand").alias("far"))


@query("dates", "SELECT strftime(date_trunc('month', o_orderdate), '%Y-%m') AS month, extract(year FROM min(o_orderdate))::INTEGER AS year, max(date_diff('day', DATE '1992-01-01', o_orderdate::DATE))::INTEGER AS days, strftime(max(o_orderdate::DATE) + INTERVAL 1 MONTH, '%Y-%m-%d') AS later, count(*) AS n FROM orders GROUP BY 1")
def dates(spark: SparkSession, sf_dir: str) -> DataFrame:
    month = F.date_format(F.date_trunc("month", "o_orderdate"), "yyyy-MM")
    day = F.to_date("o_orderdate")
    return load(spark, sf_dir, "orders").groupBy(month.alias("month")).agg(F.extract(F.lit("YEAR"), F.min("o_orderdate")).cast("int").alias("year"), F.max(F.date_diff(day, F.lit("1992-01-01").cast("date"))).alias("days"), F.date_format(F.add_months(F.max(day), 1), "yyyy-MM-dd").alias("later"), F.count(F.lit(1)).alias("n"))


@query("mathematics", "SELECT round(sum(ln(l_quantity)), 4) AS logs, round(sum(sqrt(l_quantity) + pow(l_discount, 2) + exp(-l_quantity)), 4) AS mixed, round(sum(greatest(l_tax, l_discount) - least(l_tax, l_discount)), 4) AS gap, round(corr(l_quantity, l_extendedprice), 6) AS r, round(covar_samp(l_quantity, l_extendedprice), 2) AS cov FROM lineitem")
def mathematics(spark: SparkSession, sf_dir: str) -> DataFrame:
    q, d = F.col("l_quantity"), F.col("l_discount")
    return load(spark, sf_dir, "lineitem").agg(F.round(F.sum(F.log(q)), 4).alias("logs"), F.round(F.sum(F.sqrt(q) + F.pow(d, F.lit(2)) + F.exp(-q)), 4).alias("mixed"), F.round(F.sum(F.greatest("l_tax", "l_discount") - F.least("l_tax", "l_discount")), 4).alias("gap"), F.round(F.corr("l_quantity", "l_extendedprice"), 6).alias("r"), F.round(F.covar_samp("l_quantity", "l_extendedprice"), 2).alias("cov"))


@query("arrays", "SELECT vec_id, round(list_dot_product(e, e), 5) AS norm, len(list_filter(e, lambda x: x > 0)) AS positive, round(list_sum(e[1:8]), 5) AS head FROM (SELECT vec_id, list_transform(embedding, lambda x: x::DOUBLE) AS e FROM embeddings)")
def arrays(spark: SparkSession, sf_dir: str) -> DataFrame:
    e = F.transform("embedding", lambda x: x.cast("double"))
    add = lambda s, x: s + x
    return load(spark, sf_dir, "embeddings").select("vec_id", F.round(F.aggregate(F.zip_with(e, e, lambda x, y: x * y), F.lit(0.0), add), 5).alias("norm"), F.size(F.filter(e, lambda x: x > 0)).alias("positive"), F.round(F.aggregate(F.slice(e, 1, 8), F.lit(0.0), add), 5).alias("head"))


@query("maps", "SELECT user_id, count(*) AS kinds, max(n) AS most FROM (SELECT user_id, event_type, count(*) AS n FROM events GROUP BY 1, 2) GROUP BY 1")
def maps(spark: SparkSession, sf_dir: str) -> DataFrame:
    counts = load(spark, sf_dir, "events").groupBy("user_id", "event_type").agg(F.count(F.lit(1)).alias("n"))
    m = counts.groupBy("user_id").agg(F.map_from_entries(F.collect_list(F.struct("event_type", "n"))).alias("m"))
    kept = F.map_filter(F.transform_values("m", lambda k, v: v + 0), lambda k, v: v > 0)
    return m.select("user_id", F.size(F.map_keys(kept)).cast("long").alias("kinds"), F.array_max(F.map_values(kept)).alias("most"))


@query("json_functions", "SELECT event_id, CAST(json_extract_string(props, '$.k') AS INTEGER) AS k FROM events")
def json_functions(spark: SparkSession, sf_dir: str) -> DataFrame:
    parsed = load(spark, sf_dir, "events").select("event_id", F.from_json("props", "k int").alias("p"), F.variant_get(F.parse_json("props"), "$.k", "int").alias("v"), F.get_json_object("props", "$.k").cast("int").alias("g"))
    return parsed.select("event_id", F.when(F.col("p.k").eqNullSafe(F.col("v")) & F.col("v").eqNullSafe(F.col("g")), F.col("p.k")).alias("k"))


@query("structs", "SELECT n_nationkey, n_name, r_name FROM nation JOIN region ON n_regionkey = r_regionkey")
def structs(spark: SparkSession, sf_dir: str) -> DataFrame:
    joined = load(spark, sf_dir, "nation").join(load(spark, sf_dir, "region"), F.col("n_regionkey") == F.col("r_regionkey"))
    packed = joined.groupBy("r_name").agg(F.collect_list(F.struct("n_nationkey", "n_name")).alias("nations"))
    return packed.select("r_name", F.inline("nations"))


_DRAW = "('0x' || substr(md5('{0}:' || doc_id::VARCHAR), 1, 13))::BIGINT / 4503599627370496.0::DOUBLE"
_RATES = {"de": 0.5, "en": 0.1, "es": 0.5, "fr": 0.5}


@query("sample_by_hash", f"SELECT doc_id FROM documents WHERE {_DRAW.format(7)} < 0.3")
def sample_by_hash(spark: SparkSession, sf_dir: str) -> DataFrame:
    return sample_docs(load(spark, sf_dir, "documents").select("doc_id"), 0.3, 7)


@query("sample_stratified", f"SELECT doc_id, lang FROM documents WHERE {_DRAW.format(1)} < CASE lang {' '.join(f'WHEN {chr(39)}{k}{chr(39)} THEN {v}' for k, v in _RATES.items())} END")
def sample_stratified(spark: SparkSession, sf_dir: str) -> DataFrame:
    return sample_strata(load(spark, sf_dir, "documents").select("doc_id", "lang"), "lang", _RATES, 1)


@query("recursion", "WITH RECURSIVE t(node, root, depth) AS (SELECT n_nationkey, n_nationkey, 0 FROM nation UNION ALL SELECT node // 2, root, depth + 1 FROM t WHERE node > 0) SELECT root, node, depth FROM t")
def recursion(spark: SparkSession, sf_dir: str) -> DataFrame:
    """Ancestors in a binary tree of nation keys."""
    name = f"n_{uuid.uuid4().hex}"
    load(spark, sf_dir, "nation").createOrReplaceTempView(name)
    return spark.sql(f"WITH RECURSIVE t(node, root, depth) AS (SELECT n_nationkey, n_nationkey, 0 FROM {name} UNION ALL SELECT CAST(node div 2 AS INT), root, depth + 1 FROM t WHERE node > 0) SELECT root, node, depth FROM t")


@query("sql_functions", "SELECT source, round(max(n)::DOUBLE / sum(n), 6) AS purity, round(sum(-n / s * ln(n / s)), 6) AS entropy FROM (SELECT source, lang, count(*)::DOUBLE AS n, sum(count(*)) OVER (PARTITION BY source)::DOUBLE AS s FROM documents GROUP BY 1, 2) GROUP BY 1")
def sql_functions(spark: SparkSession, sf_dir: str) -> DataFrame:
    """The aggregates as SQL functions."""
    register(spark)
    name = f"d_{uuid.uuid4().hex}"
    load(spark, sf_dir, "documents").groupBy("source", "lang").agg(F.count(F.lit(1)).alias("n")).createOrReplaceTempView(name)
    return spark.sql(f"SELECT source, round(purity_agg(n), 6) AS purity, round(entropy_agg(n), 6) AS entropy FROM {name} GROUP BY source")


@query("table_function", "SELECT item_id, len(list_filter(regexp_split_to_array(lower(text), '[^\\p{L}]+'), lambda w: w <> ''))::BIGINT AS n FROM benchmark")
def table_function(spark: SparkSession, sf_dir: str) -> DataFrame:
    register(spark)
    name = f"b_{uuid.uuid4().hex}"
    load(spark, sf_dir, "benchmark").createOrReplaceTempView(name)
    return spark.sql(f"SELECT item_id, count(*) AS n FROM {name}, LATERAL tokens(text) GROUP BY item_id")


@query("cosine_udf", "WITH q AS (SELECT list_transform(embedding, lambda x: x::DOUBLE) AS q FROM embeddings ORDER BY vec_id LIMIT 1), e AS (SELECT vec_id, list_transform(embedding, lambda x: x::DOUBLE) AS e FROM embeddings) SELECT vec_id, round(list_cosine_similarity(e, q), 5) AS cosine, true AS same FROM e, q")
def cosine_function(spark: SparkSession, sf_dir: str) -> DataFrame:
    e = load(spark, sf_dir, "embeddings")
    q = F.array(*(F.lit(float(x)) for x in e.orderBy("vec_id").head()["embedding"]))
    v = F.col("embedding").cast("array<double>")
    both = e.select("vec_id", cosine_udf(v, q).alias("u"), cosine(v, q).alias("n"))
    return both.select("vec_id", F.round("n", 5).alias("cosine"), (F.abs(F.col("u") - F.col("n")) < 1e-9).alias("same"))


@query("drop_copies", "SELECT min(doc_id) AS doc_id FROM documents GROUP BY text")
def drop_copies_(spark: SparkSession, sf_dir: str) -> DataFrame:
    return drop_copies(load(spark, sf_dir, "documents").select("doc_id", "text")).select("doc_id")


@query("salted_sum", "SELECT event_type, round(sum(value), 4) AS total FROM events GROUP BY 1")
def salted_sum_(spark: SparkSession, sf_dir: str) -> DataFrame:
    return salted_sum(load(spark, sf_dir, "events").select("event_id", "event_type", "value"), "event_type", "value").select("event_type", F.round("total", 4).alias("total"))


@query("observed_counters", "SELECT count(*) AS n, count(*) FILTER (text = '') AS empty FROM documents")
def observed_counters(spark: SparkSession, sf_dir: str) -> DataFrame:
    seen = Observation()
    docs = load(spark, sf_dir, "documents").observe(seen, F.count(F.lit(1)).alias("n"), F.count_if(F.col("text") == "").alias("empty"))
    docs.select("doc_id").write.format("noop").mode("overwrite").save()
    return spark.createDataFrame([(seen.get["n"], seen.get["empty"])], "n long, empty long")


@query("tree_json")
def tree_json(spark: SparkSession, sf_dir: str) -> DataFrame:
    """A tree to JSON and back to rows."""
    from ..operators.tree import label_tree
    from .core_queries import _tree

    mat, leaves, nodes = _tree(spark, sf_dir)
    register(spark)
    name = f"t_{uuid.uuid4().hex}"
    spark.createDataFrame([(to_json(label_tree(mat, nodes, leaves)),)], "tree string").createOrReplaceTempView(name)
    return spark.sql(f"SELECT node, parent, label, n_docs FROM {name}, LATERAL tree_rows(tree)")


# Streams


_DAYS = "SELECT event_type, strftime(date_trunc('day', ts), '%Y-%m-%d') AS day, count(*) AS n FROM events GROUP BY 1, 2"


@query("stream_windows", _DAYS)
def stream_windows(spark: SparkSession, sf_dir: str) -> DataFrame:
    counts = run_to_table(window_counts(events_stream(spark, sf_dir), "event_type", "1 day"), "complete")
    return counts.select("event_type", F.date_format("window.start", "yyyy-MM-dd").alias("day"), "n")


@query("stream_sliding", "SELECT event_type, strftime(s, '%Y-%m-%d') AS day, count(*) AS n FROM (SELECT event_type, unnest([date_trunc('day', ts), date_trunc('day', ts) - INTERVAL 1 DAY]) AS s FROM events) GROUP BY 1, 2")
def stream_sliding(spark: SparkSession, sf_dir: str) -> DataFrame:
    counts = run_to_table(window_counts(events_stream(spark, sf_dir), "event_type", "2 days", "1 day"), "complete")
    return counts.select("event_type", F.date_format("window.start", "yyyy-MM-dd").alias("day"), "n")


@query("stream_sessions", """WITH g AS (SELECT user_id, ts, CASE WHEN ts - lag(ts) OVER (PARTITION BY user_id ORDER BY ts) < INTERVAL 6 HOUR THEN 0 ELSE 1 END AS fresh FROM events),
s AS (SELECT user_id, sum(fresh) OVER (PARTITION BY user_id ORDER BY ts ROWS UNBOUNDED PRECEDING) AS k FROM g) SELECT user_id, count(*) AS n FROM s GROUP BY user_id, k""")
def stream_sessions(spark: SparkSession, sf_dir: str) -> DataFrame:
    return run_to_last(window_counts(events_stream(spark, sf_dir), "user_id", "1 day", gap="6 hours")).select("user_id", "n")


@query("stream_dedup", "SELECT event_id FROM events")
def stream_dedup(spark: SparkSession, sf_dir: str) -> DataFrame:
    twice = events_stream(spark, sf_dir)
    return run_to_files(dedup_stream(twice.union(twice), "event_id", "40 days")).select("event_id")


@query("stream_running_sums", "SELECT event_type, user_id % 10 AS bucket, round(sum(value), 4) AS s, count(*) AS n FROM events GROUP BY 1, 2")
def stream_running_sums(spark: SparkSession, sf_dir: str) -> DataFrame:
    rows = events_stream(spark, sf_dir).select("event_type", (F.col("user_id") % 10).alias("bucket"), "value")
    sums = run_to_table(running_sums(rows, ("event_type", "bucket"), "value"), "update")
    return sums.groupBy("event_type", "bucket").agg(F.round(F.max_by("s", "n"), 4).alias("s"), F.max("n").alias("n"))


@query("stream_join", "SELECT a.event_id AS click, b.event_id AS purchase FROM events a JOIN events b ON a.user_id = b.user_id AND b.ts >= a.ts AND b.ts <= a.ts + INTERVAL 3600 SECOND WHERE a.event_type = 'click' AND b.event_type = 'purchase'")
def stream_join(spark: SparkSession, sf_dir: str) -> DataFrame:
    e = events_stream(spark, sf_dir)
    joined = stream_interval_join(e.where("event_type = 'click'"), e.where("event_type = 'purchase'"), "user_id", 3600, "40 days")
    return run_to_files(joined.select(F.col("l_event_id").alias("click"), F.col("r_event_id").alias("purchase")))


@query("stream_upsert", "SELECT event_type, count(*) AS n FROM events GROUP BY 1")
def stream_upsert(spark: SparkSession, sf_dir: str) -> DataFrame:
    path = _scratch(spark)
    upsert(events_stream(spark, sf_dir).select("event_id", "event_type"), path)
    return spark.read.parquet(path).groupBy("event_type").agg(F.count(F.lit(1)).alias("n"))


_PLACED = f"WITH RECURSIVE {oracle.partition()}, {oracle.placed()} SELECT doc_id, leaf::INTEGER AS leaf, round(density, 6) AS density, assigned_by FROM placed"


@query("model_round_trip", _PLACED)
def model_round_trip(spark: SparkSession, sf_dir: str) -> DataFrame:
    """A model that is fitted, saved and loaded again puts every document to its densest leaf."""
    from ..sources import model

    path = _scratch(spark)
    model.save(model.fit(load(spark, sf_dir, "documents")), path)
    placed = model.score(load(spark, sf_dir, "documents"), model.load(spark, path))
    return placed.withColumn("density", F.round("density", 6))


@query("model_views", f"WITH RECURSIVE {oracle.partition()} SELECT leaf::INTEGER AS leaf, count(*) AS n_docs, (SELECT count(*) FROM leaf_words w WHERE w.leaf = leaf_docs.leaf) AS n_words FROM leaf_docs GROUP BY leaf")
def model_views(spark: SparkSession, sf_dir: str) -> DataFrame:
    """A model's tables as SQL views."""
    from ..functions.sqlapi import register
    from ..sources.model import fit

    register(spark, fit(load(spark, sf_dir, "documents")))
    return spark.sql("SELECT d.leaf, d.n_docs, w.n_words FROM (SELECT leaf, count(*) AS n_docs FROM leaf_docs GROUP BY leaf) d JOIN (SELECT leaf, count(*) AS n_words FROM leaf_words GROUP BY leaf) w ON w.leaf = d.leaf")


@query("stream_late_rows", "WITH c AS (SELECT date_trunc('day', max(ts)) - INTERVAL 10 DAY AS mid FROM events) SELECT count(*) FILTER (ts >= mid) AS kept, count(*) FILTER (ts < mid - INTERVAL 2 DAY) AS dropped FROM events, c")
def stream_late_rows(spark: SparkSession, sf_dir: str) -> DataFrame:
    """Events of the last ten days arrive first; those of more than two days before these come too late for their windows, are dropped and counted."""
    path = _scratch(spark)
    rows = load(spark, sf_dir, "events").withColumn("ts", F.col("ts").cast("timestamp"))
    mid = rows.agg(F.date_trunc("day", F.max("ts")) - F.expr("INTERVAL 10 DAYS")).head()[0]
    late = rows.where(F.col("ts") < F.lit(mid) - F.expr("INTERVAL 2 DAYS"))
    early = rows.where(F.col("ts") >= F.lit(mid))
    # Rows are judged by the watermark of the batch before, so one more batch lies between.
    early.where("event_id % 2 = 0").coalesce(1).write.parquet(f"{path}/1")
    early.where("event_id % 2 <> 0").coalesce(1).write.parquet(f"{path}/2")
    late.coalesce(1).write.parquet(f"{path}/3")
    return late_rows(spark.readStream.schema(rows.schema).option("maxFilesPerTrigger", 1).option("recursiveFileLookup", "true").parquet(path), "event_type", "1 day")


@query("stream_assign", _PLACED)
def stream_assign(spark: SparkSession, sf_dir: str) -> DataFrame:
    """Documents as a stream to the leaves of a model that was fitted on them."""
    from ..sources.model import fit
    from ..streaming.streams import assign_stream

    model = fit(load(spark, sf_dir, "documents"))
    return run_to_files(assign_stream(io.stream(spark, sf_dir, "documents"), model)).withColumn("density", F.round("density", 6))


@query("stream_drift", "SELECT strftime(date_trunc('day', ts), '%Y-%m-%d') AS day, count(*) AS n, round(avg(CASE WHEN value < 10 THEN 1.0 ELSE 0.0 END), 6) AS share FROM events GROUP BY 1")
def stream_drift(spark: SparkSession, sf_dir: str) -> DataFrame:
    """Share of thin assignments a day, with event values in the place of densities."""
    e = events_stream(spark, sf_dir).select("ts", F.col("value").alias("density"), F.lit("populated").alias("assigned_by"))
    return run_to_table(drift(e, "1 day", 10.0), "complete").select(F.date_format("window.start", "yyyy-MM-dd").alias("day"), "n", F.round("share", 6).alias("share"))


