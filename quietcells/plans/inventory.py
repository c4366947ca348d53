"""Surrounding operators that users of the methods need, each as a small query with its SQL."""

from __future__ import annotations

from pyspark.sql import DataFrame, SparkSession
from pyspark.sql import Window as W
from pyspark.sql import functions as F

from .._store import scratch
from ..sources.tables import csv, json, table


def _events(s: SparkSession, d: str) -> DataFrame:
    return table(s, d, "events")


def _csv_round_trip(s: SparkSession, d: str) -> DataFrame:
    path = scratch(s, "csv")
    table(s, d, "nation").select("n_nationkey", "n_name").write.csv(path, header=True)
    return csv(s, path, "n_nationkey long, n_name string")


def _json_round_trip(s: SparkSession, d: str) -> DataFrame:
    path = scratch(s, "json")
    table(s, d, "region").select("r_regionkey", "r_name").write.json(path)
    return json(s, path, "r_regionkey long, r_name string")


def _as_of(s: SparkSession, d: str) -> DataFrame:
    """The release version (one a week) that was valid when an event happened: events and versions in one ordered stream."""
    e = _events(s, d).select(F.unix_seconds(F.col("ts").cast("timestamp")).alias("t"), "event_id", F.lit(None).cast("int").alias("version"))
    start = s.range(5).select((F.lit(1704067200) + F.col("id") * 604800).alias("t"), F.lit(None).cast("long").alias("event_id"), F.col("id").cast("int").alias("version"))
    # Versions are put into every day's slice, so that no slice needs rows of another.
    day = (F.col("t") / 86400).cast("long")
    slices = e.withColumn("day", day)
    days = s.range(19723, 19723 + 40).select(F.col("id").alias("day"))
    both = slices.unionByName(start.crossJoin(days).where((F.col("t") / 86400).cast("long") <= F.col("day")).select("t", "event_id", "version", "day"))
    line = W.partitionBy("day").orderBy("t", F.col("event_id").isNotNull()).rowsBetween(W.unboundedPreceding, 0)
    seen = both.withColumn("v", F.last("version", ignorenulls=True).over(line)).where("event_id is not null")
    return seen.groupBy("v").agg(F.count("*").alias("n")).withColumnRenamed("v", "version")


def _range_join(s: SparkSession, d: str) -> DataFrame:
    """Values to overlapping intervals of width 25, by 10-wide buckets that make the join an equi-join."""
    v = _events(s, d).select("value", F.floor(F.col("value") / 10).cast("long").alias("b"))
    i = s.range(20).select(F.col("id").alias("interval_id"), (F.col("id") * 15.0).alias("lo"), (F.col("id") * 15.0 + 25.0).alias("hi"))
    cut = i.select("*", F.explode(F.sequence(F.floor(F.col("lo") / 10).cast("long"), F.floor(F.col("hi") / 10).cast("long"))).alias("b"))
    return v.join(cut, "b").where("value >= lo and value < hi").groupBy("interval_id").agg(F.count("*").alias("n"))


def _recursive(s: SparkSession, d: str) -> DataFrame:
    """Powers of two up to the largest event id, and the events whose ids lie from each up to the next."""
    e = _events(s, d)
    steps = s.sql("WITH RECURSIVE t(n, top) AS (SELECT CAST(1 AS BIGINT), max(event_id) FROM {e} UNION ALL SELECT n * 2, top FROM t WHERE n < top) SELECT n FROM t", e=e)
    held = e.where("event_id > 0").groupBy(F.expr("shiftleft(CAST(1 AS BIGINT), length(bin(event_id)) - 1)").alias("n")).agg(F.count("*").alias("events"))
    return steps.join(held, "n", "left").select("n", F.coalesce("events", F.lit(0).cast("long")).alias("events"))


def _set_ops(s: SparkSession, d: str) -> DataFrame:
    a = _events(s, d).where("event_id % 2 = 0").select("event_type")
    b = _events(s, d).where("event_id % 3 = 0").select("event_type")
    tag = lambda df, k: df.groupBy().agg(F.count("*").alias("n")).select(F.lit(k).alias("op"), "n")
    return tag(a.union(b), "union_all").unionByName(tag(a.union(b).distinct(), "union")).unionByName(tag(a.intersectAll(b), "intersect_all")).unionByName(tag(a.exceptAll(b), "except_all"))


SET_SQL = """WITH a AS (SELECT event_type FROM events WHERE event_id % 2 = 0), b AS (SELECT event_type FROM events WHERE event_id % 3 = 0)
SELECT 'union_all' AS op, count(*) AS n FROM (SELECT * FROM a UNION ALL SELECT * FROM b) UNION ALL SELECT 'union', count(*) FROM (SELECT * FROM a UNION SELECT * FROM b)
UNION ALL SELECT 'intersect_all', count(*) FROM (SELECT * FROM a INTERSECT ALL SELECT * FROM b) UNION ALL SELECT 'except_all', count(*) FROM (SELECT * FROM a EXCEPT ALL SELECT * FROM b)"""

OPERATORS = {
    "op_filter": (lambda s, d: _events(s, d).where("value between 10 and 20 and event_type like '%i%' and not (user_id % 7 = 0) and event_type is not null").select("event_id", "value"), "SELECT event_id, value FROM events WHERE value BETWEEN 10 AND 20 AND event_type LIKE '%i%' AND NOT (user_id % 7 = 0) AND event_type IS NOT NULL"),
    "op_banding": (lambda s, d: _events(s, d).select("event_id", F.greatest(F.lit(0), F.least(F.lit(31), F.floor(F.col("value") / 10))).cast("int").alias("band")), "SELECT event_id, greatest(0, least(31, floor(value / 10)))::INTEGER AS band FROM events"),
    "op_csv": (_csv_round_trip, "SELECT n_nationkey::BIGINT AS n_nationkey, n_name FROM nation"),
    "op_json": (_json_round_trip, "SELECT r_regionkey::BIGINT AS r_regionkey, r_name FROM region"),
    "op_json_field": (lambda s, d: _events(s, d).groupBy(F.get_json_object("props", "$.k").cast("int").alias("k")).agg(F.count("*").alias("n")), "SELECT (props->>'$.k')::INTEGER AS k, count(*) AS n FROM events GROUP BY 1"),
    "op_join": (lambda s, d: table(s, d, "lineitem").join(table(s, d, "orders"), F.col("l_orderkey") == F.col("o_orderkey")).groupBy(F.year("o_orderdate").alias("y")).agg(F.count("*").alias("n"), F.round(F.sum("l_quantity"), 2).alias("q")), "SELECT year(o_orderdate)::INTEGER AS y, count(*) AS n, round(sum(l_quantity), 2) AS q FROM lineitem JOIN orders ON l_orderkey = o_orderkey GROUP BY 1"),
    "op_semi_anti": (lambda s, d: table(s, d, "customer").join(table(s, d, "orders"), F.col("c_custkey") == F.col("o_custkey"), "left_semi").agg(F.count("*").alias("n")).select(F.lit("semi").alias("kind"), "n").unionByName(table(s, d, "customer").join(table(s, d, "orders"), F.col("c_custkey") == F.col("o_custkey"), "left_anti").agg(F.count("*").alias("n")).select(F.lit("anti").alias("kind"), "n")), "SELECT 'semi' AS kind, count(*) AS n FROM customer WHERE c_custkey IN (SELECT o_custkey FROM orders) UNION ALL SELECT 'anti', count(*) FROM customer WHERE c_custkey NOT IN (SELECT o_custkey FROM orders)"),
    "op_range_join": (_range_join, "SELECT i.range AS interval_id, count(*) AS n FROM events JOIN range(20) i ON value >= i.range * 15 AND value < i.range * 15 + 25 GROUP BY 1"),
    "op_asof": (_as_of, "SELECT least(4, floor((epoch(ts) - 1704067200) / 604800))::INTEGER AS version, count(*) AS n FROM events GROUP BY 1"),
    "op_aggregates": (lambda s, d: _events(s, d).groupBy("event_type").agg(F.count("*").alias("n"), F.round(F.avg("value"), 6).alias("mean"), F.round(F.min("value"), 6).alias("lo"), F.round(F.max("value"), 6).alias("hi"), F.round(F.var_samp("value"), 4).alias("var"), F.countDistinct("user_id").alias("users"), F.round(F.percentile("value", 0.5), 6).alias("median")), "SELECT event_type, count(*) AS n, round(avg(value), 6) AS mean, round(min(value), 6) AS lo, round(max(value), 6) AS hi, round(var_samp(value), 4) AS var, count(DISTINCT user_id) AS users, round(quantile_cont(value, 0.5), 6) AS median FROM events GROUP BY 1"),
    "op_cube": (lambda s, d: _events(s, d).cube("event_type", F.dayofweek("ts").alias("dow")).agg(F.count("*").alias("n")).select("event_type", "dow", "n"), "SELECT event_type, (dayofweek(ts) + 1)::INTEGER AS dow, count(*) AS n FROM events GROUP BY CUBE (event_type, (dayofweek(ts) + 1)::INTEGER)"),
    "op_rollup": (lambda s, d: _events(s, d).rollup("event_type", F.dayofmonth("ts").alias("day")).agg(F.count("*").alias("n")).select("event_type", "day", "n"), "SELECT event_type, dayofmonth(ts)::INTEGER AS day, count(*) AS n FROM events GROUP BY ROLLUP (event_type, dayofmonth(ts)::INTEGER)"),
    "op_pivot": (lambda s, d: table(s, d, "orders").groupBy(F.year("o_orderdate").alias("y")).pivot("o_orderstatus", ["F", "O", "P"]).count().fillna(0, ["F", "O", "P"]), "SELECT year(o_orderdate)::INTEGER AS y, count(*) FILTER (WHERE o_orderstatus = 'F') AS F, count(*) FILTER (WHERE o_orderstatus = 'O') AS O, count(*) FILTER (WHERE o_orderstatus = 'P') AS P FROM orders GROUP BY 1"),
    "op_window": (lambda s, d: _events(s, d).select("event_id", F.row_number().over(W.partitionBy("user_id").orderBy("ts", "event_id")).alias("rn"), F.round(F.coalesce(F.lag("value").over(W.partitionBy("user_id").orderBy("ts", "event_id")), F.lit(0.0)), 6).alias("before"), F.round(F.sum("value").over(W.partitionBy("user_id").orderBy("ts", "event_id").rowsBetween(W.unboundedPreceding, 0)), 4).alias("running")), "SELECT event_id, (row_number() OVER w)::INTEGER AS rn, round(coalesce(lag(value) OVER w, 0), 6) AS before, round(sum(value) OVER (PARTITION BY user_id ORDER BY ts, event_id ROWS UNBOUNDED PRECEDING), 4) AS running FROM events WINDOW w AS (PARTITION BY user_id ORDER BY ts, event_id)"),
    "op_topk": (lambda s, d: _events(s, d).select("event_id", "value").orderBy(F.desc("value"), "event_id").limit(25), "SELECT event_id, value FROM events ORDER BY value DESC, event_id LIMIT 25"),
    "op_set": (_set_ops, SET_SQL),
    "op_recursive": (_recursive, "WITH RECURSIVE t(n, top) AS (SELECT 1::BIGINT, max(event_id) FROM events UNION ALL SELECT n * 2, top FROM t WHERE n < top) SELECT n, count(event_id) AS events FROM t LEFT JOIN events ON event_id >= n AND event_id < 2 * n GROUP BY 1"),
    "op_exists": (lambda s, d: table(s, d, "customer").where(F.col("c_acctbal") > table(s, d, "customer").agg(F.avg("c_acctbal")).scalar()).agg(F.count("*").alias("n")), "SELECT count(*) AS n FROM customer WHERE c_acctbal > (SELECT avg(c_acctbal) FROM customer)"),
    "op_arrays": (lambda s, d: table(s, d, "embeddings").select("vec_id", F.round(F.aggregate(F.transform("embedding", lambda x: x.cast("double") * x.cast("double")), F.lit(0.0), lambda a, b: a + b), 4).alias("norm2"), F.size(F.filter("embedding", lambda x: x > 0)).alias("positive")), "SELECT vec_id, round(list_sum(list_transform(embedding, lambda x: x::DOUBLE * x::DOUBLE)), 4) AS norm2, len(list_filter(embedding, lambda x: x > 0))::INTEGER AS positive FROM embeddings"),
    "op_strings": (lambda s, d: table(s, d, "documents").select("doc_id", F.lower(F.substring("source", 1, 3)).alias("head"), F.md5(F.concat_ws("|", "lang", "source")).alias("h"), F.regexp_extract("source", r"(\d+)$", 1).alias("number")), "SELECT doc_id, lower(substr(source, 1, 3)) AS head, md5(lang || '|' || source) AS h, regexp_extract(source, '(\\d+)$', 1) AS number FROM documents"),
    "op_dates": (lambda s, d: table(s, d, "orders").select("o_orderkey", F.year("o_orderdate").alias("y"), F.quarter("o_orderdate").alias("q"), F.datediff("o_orderdate", F.lit("1995-01-01")).alias("days")), "SELECT o_orderkey, year(o_orderdate)::INTEGER AS y, quarter(o_orderdate)::INTEGER AS q, date_diff('day', DATE '1995-01-01', o_orderdate::DATE)::INTEGER AS days FROM orders"),
    "op_sample": (lambda s, d: _events(s, d).where(F.conv(F.substring(F.md5(F.concat(F.lit("s|"), F.col("event_id").cast("string"))), 1, 4), 16, 10).cast("int") < 6554).select("event_id"), "SELECT event_id FROM events WHERE ('0x' || substr(md5('s|' || event_id), 1, 4))::INTEGER < 6554"),
}
