"""Relational operators around the methods, one named query each (o_)."""

from __future__ import annotations

import uuid

import pandas as pd
from pyspark.sql import Window as W
from pyspark.sql import functions as F

from . import sources
from .functions.distance import edit
from .sources import shared_dir, table

QUERIES: dict = {}
SQL: dict[str, str] = {}


def query(sql: str | None = None, name: str | None = None):
    def add(f):
        QUERIES[name or f.__name__] = f
        if sql is not None:
            SQL[name or f.__name__] = sql
        return f

    return add


def _t(spark, sf, name, *cols):
    df = table(spark, sf, name)
    return df.select(*cols) if cols else df


# ------------------------------------------------------------ scans, filters


@query("SELECT l_returnflag, count(*) AS n, round(sum(l_quantity), 4) AS quantity FROM lineitem WHERE l_quantity > 30 AND l_discount <= 0.05 GROUP BY ALL")
def o_scan_prune(spark, sf):
    return _t(spark, sf, "lineitem", "l_returnflag", "l_quantity", "l_discount").where("l_quantity > 30 AND l_discount <= 0.05D").groupBy("l_returnflag").agg(F.count("*").alias("n"), F.round(F.sum("l_quantity"), 4).alias("quantity"))


@query("SELECT p_partkey, p_name FROM part WHERE (p_name LIKE 'red%' OR regexp_matches(p_name, 'rod$')) AND p_type IN ('SMALL', 'LARGE') AND p_size BETWEEN 5 AND 30 AND p_brand IS NOT DISTINCT FROM p_brand")
def o_filter_predicates(spark, sf):
    rows = _t(spark, sf, "part", "p_partkey", "p_name", "p_type", "p_size", "p_brand")
    return rows.where((F.col("p_name").like("red%") | F.col("p_name").rlike("rod$")) & F.col("p_type").isin("SMALL", "LARGE") & F.col("p_size").between(5, 30) & F.col("p_brand").eqNullSafe(F.col("p_brand"))).select("p_partkey", "p_name")


# -------------------------------------------------------------------- joins

_JOIN = "SELECT p_type, count(*) AS n, round(sum(l_extendedprice), 2) AS price FROM lineitem JOIN part ON l_partkey = p_partkey GROUP BY ALL"


def _joined(hint: str):
    def run(spark, sf):
        part = _t(spark, sf, "part", "p_partkey", "p_type").hint(hint)
        return _t(spark, sf, "lineitem", "l_partkey", "l_extendedprice").join(part, F.col("l_partkey") == F.col("p_partkey")).groupBy("p_type").agg(F.count("*").alias("n"), F.round(F.sum("l_extendedprice"), 2).alias("price"))

    return run


query(_JOIN, "o_join_hash")(_joined("shuffle_hash"))
query(_JOIN, "o_join_merge")(_joined("merge"))


@query(_JOIN)
def o_join_broadcast(spark, sf):
    """The part side is broadcast by the optimiser's own size check, not by a hint."""
    return _t(spark, sf, "lineitem", "l_partkey", "l_extendedprice").join(_t(spark, sf, "part", "p_partkey", "p_type"), F.col("l_partkey") == F.col("p_partkey")).groupBy("p_type").agg(F.count("*").alias("n"), F.round(F.sum("l_extendedprice"), 2).alias("price"))


_BANDS = [(0, 0.0, 1000.0), (1, 1000.0, 50000.0), (2, 50000.0, 200000.0), (3, 200000.0, 1e12)]
_BAND_SQL = "(VALUES " + ", ".join(f"({b}, {lo}::DOUBLE, {hi}::DOUBLE)" for b, lo, hi in _BANDS) + ") AS t(band, lo, hi)"


@query(f"SELECT band, count(*) AS n FROM orders JOIN {_BAND_SQL} ON o_totalprice >= lo AND o_totalprice < hi GROUP BY ALL")
def o_join_theta(spark, sf):
    """Price bands, a handful of fixed rows, by a nested loop against the broadcast bands."""
    bands = spark.createDataFrame(_BANDS, "band int, lo double, hi double")
    return _t(spark, sf, "orders", "o_totalprice").join(F.broadcast(bands), (F.col("o_totalprice") >= F.col("lo")) & (F.col("o_totalprice") < F.col("hi"))).groupBy("band").agg(F.count("*").alias("n"))


@query("SELECT c_custkey, count(*) AS n FROM customer JOIN orders ON o_totalprice BETWEEN c_acctbal * 10 - 20 AND c_acctbal * 10 + 20 GROUP BY ALL")
def o_range_join(spark, sf):
    """A band join turned into an equi-join on buckets as wide as the band: two buckets are probed at most."""
    width = 40.0
    c = _t(spark, sf, "customer", "c_custkey", "c_acctbal").withColumn("lo", F.col("c_acctbal") * 10 - 20).withColumn("hi", F.col("c_acctbal") * 10 + 20)
    c = c.withColumn("bucket", F.explode(F.sequence(F.floor(F.col("lo") / width), F.floor(F.col("hi") / width))))
    o = _t(spark, sf, "orders", "o_totalprice").withColumn("bucket", F.floor(F.col("o_totalprice") / width))
    return c.join(o, "bucket").where("o_totalprice BETWEEN lo AND hi").groupBy("c_custkey").agg(F.count("*").alias("n"))


@query("SELECT c_custkey FROM customer WHERE EXISTS (SELECT 1 FROM orders WHERE o_custkey = c_custkey)")
def o_join_semi(spark, sf):
    return _t(spark, sf, "customer", "c_custkey").join(_t(spark, sf, "orders", "o_custkey"), F.col("c_custkey") == F.col("o_custkey"), "left_semi")


@query("SELECT c_custkey FROM customer WHERE NOT EXISTS (SELECT 1 FROM orders WHERE o_custkey = c_custkey AND o_orderstatus = 'P')")
def o_join_anti(spark, sf):
    return _t(spark, sf, "customer", "c_custkey").join(_t(spark, sf, "orders", "o_custkey", "o_orderstatus").where("o_orderstatus = 'P'"), F.col("c_custkey") == F.col("o_custkey"), "left_anti")


@query("SELECT c_custkey, o_orderkey FROM (SELECT c_custkey FROM customer WHERE c_mktsegment = 'BUILDING') FULL OUTER JOIN (SELECT o_orderkey, o_custkey FROM orders WHERE o_orderstatus = 'P') ON c_custkey = o_custkey")
def o_join_full(spark, sf):
    a, b = _t(spark, sf, "customer", "c_custkey", "c_mktsegment").where("c_mktsegment = 'BUILDING'"), _t(spark, sf, "orders", "o_orderkey", "o_custkey", "o_orderstatus").where("o_orderstatus = 'P'")
    return a.join(b, F.col("c_custkey") == F.col("o_custkey"), "full_outer").select("c_custkey", "o_orderkey")


@query("SELECT e.event_id, (SELECT max_by(p.event_id, (p.ts, p.event_id)) FROM events p WHERE p.user_id = e.user_id AND p.event_type = 'purchase' AND (p.ts < e.ts OR (p.ts = e.ts AND p.event_id < e.event_id))) AS purchase_id FROM events e WHERE event_type = 'error'")
def o_asof(spark, sf):
    """As-of join by a window: the last purchase before each error of a user."""
    w = W.partitionBy("user_id").orderBy("ts", "event_id").rowsBetween(W.unboundedPreceding, -1)
    rows = _t(spark, sf, "events", "event_id", "ts", "user_id", "event_type").where(F.col("event_type").isin("purchase", "error"))
    last = F.last(F.when(F.col("event_type") == "purchase", F.col("event_id")), ignorenulls=True).over(w)
    return rows.withColumn("purchase_id", last).where("event_type = 'error'").select("event_id", "purchase_id")


@query("SELECT a.event_id AS error_id, b.event_id AS click_id FROM events a JOIN events b ON a.user_id = b.user_id AND a.event_type = 'error' AND b.event_type = 'click' AND b.ts >= a.ts - INTERVAL 1 HOUR AND b.ts <= a.ts + INTERVAL 1 HOUR")
def o_interval_join(spark, sf):
    """Clicks within an hour of an error: an equi-join on user and hour bucket, then the exact range."""
    e = _t(spark, sf, "events", "event_id", "ts", "user_id", "event_type")
    hour = F.floor(F.unix_timestamp(F.col("ts").cast("timestamp")) / 3600)
    a = e.where("event_type = 'error'").select("user_id", F.col("event_id").alias("error_id"), F.col("ts").alias("at"), F.explode(F.array(hour - 1, hour, hour + 1)).alias("hour"))
    b = e.where("event_type = 'click'").select("user_id", F.col("event_id").alias("click_id"), "ts", hour.alias("hour"))
    return a.join(b, ["user_id", "hour"]).where("ts >= at - INTERVAL 1 HOUR AND ts <= at + INTERVAL 1 HOUR").select("error_id", "click_id")


# ------------------------------------------------------------- aggregations


@query("SELECT l_returnflag, count(DISTINCT l_partkey) AS parts, count(DISTINCT l_suppkey) AS suppliers FROM lineitem GROUP BY ALL")
def o_agg_distinct(spark, sf):
    return _t(spark, sf, "lineitem", "l_returnflag", "l_partkey", "l_suppkey").groupBy("l_returnflag").agg(F.count_distinct("l_partkey").alias("parts"), F.count_distinct("l_suppkey").alias("suppliers"))


_GROUPED = "SELECT o_orderstatus, o_orderpriority, count(*) AS n, grouping(o_orderstatus, o_orderpriority) AS level FROM orders GROUP BY {}"


@query(_GROUPED.format("CUBE (o_orderstatus, o_orderpriority)"))
def o_agg_cube(spark, sf):
    return _t(spark, sf, "orders", "o_orderstatus", "o_orderpriority").cube("o_orderstatus", "o_orderpriority").agg(F.count("*").alias("n"), F.grouping_id().alias("level"))


@query(_GROUPED.format("ROLLUP (o_orderstatus, o_orderpriority)"))
def o_agg_rollup(spark, sf):
    return _t(spark, sf, "orders", "o_orderstatus", "o_orderpriority").rollup("o_orderstatus", "o_orderpriority").agg(F.count("*").alias("n"), F.grouping_id().alias("level"))


@query(_GROUPED.format("GROUPING SETS ((o_orderstatus), (o_orderpriority), ())"))
def o_agg_gsets(spark, sf):
    rows = _t(spark, sf, "orders", "o_orderstatus", "o_orderpriority")
    sets = [[F.col("o_orderstatus")], [F.col("o_orderpriority")], []]
    return rows.groupingSets(sets, "o_orderstatus", "o_orderpriority").agg(F.count("*").alias("n"), F.grouping_id().alias("level"))


@query("SELECT r_name, count(*) FILTER (c_mktsegment = 'BUILDING') AS building, count(*) FILTER (c_mktsegment = 'MACHINERY') AS machinery FROM customer JOIN nation ON c_nationkey = n_nationkey JOIN region ON n_regionkey = r_regionkey GROUP BY ALL")
def o_agg_pivot(spark, sf):
    where = _t(spark, sf, "nation", "n_nationkey", "n_regionkey").join(_t(spark, sf, "region"), F.col("n_regionkey") == F.col("r_regionkey"))
    rows = _t(spark, sf, "customer", "c_nationkey", "c_mktsegment").join(where, F.col("c_nationkey") == F.col("n_nationkey"))
    out = rows.groupBy("r_name").pivot("c_mktsegment", ["BUILDING", "MACHINERY"]).agg(F.count(F.lit(1)))
    return out.select("r_name", F.coalesce("BUILDING", F.lit(0)).alias("building"), F.coalesce("MACHINERY", F.lit(0)).alias("machinery"))


@query("SELECT o_orderstatus, round(stddev_samp(o_totalprice), 3) AS sd, round(corr(o_totalprice, o_custkey), 6) AS c, max_by(o_orderkey, (o_totalprice, o_orderkey)) AS dearest, bool_or(o_totalprice > 400000) AS any_dear, count(*) FILTER (o_totalprice > 100000) AS dear FROM orders GROUP BY ALL")
def o_agg_measures(spark, sf):
    return _t(spark, sf, "orders", "o_orderstatus", "o_totalprice", "o_custkey", "o_orderkey").groupBy("o_orderstatus").agg(
        F.round(F.stddev_samp("o_totalprice"), 3).alias("sd"), F.round(F.corr("o_totalprice", "o_custkey"), 6).alias("c"), F.max_by("o_orderkey", F.struct("o_totalprice", "o_orderkey")).alias("dearest"),
        F.bool_or(F.col("o_totalprice") > 400000).alias("any_dear"), F.count_if(F.col("o_totalprice") > 100000).alias("dear"),
    )


@query()
def o_agg_approx(spark, sf):
    rows = _t(spark, sf, "events", "event_type", "user_id", "value")
    return rows.groupBy("event_type").agg(F.approx_count_distinct("user_id").alias("users"), F.hll_sketch_estimate(F.hll_sketch_agg("user_id")).alias("users_hll"), F.approx_percentile("value", 0.5).alias("median"))


# ------------------------------------------------------------------ windows


@query("SELECT o_orderkey, row_number() OVER w AS rn, rank() OVER (PARTITION BY o_custkey ORDER BY o_orderpriority) AS rk, dense_rank() OVER (PARTITION BY o_custkey ORDER BY o_orderpriority) AS dr, ntile(4) OVER w AS nt FROM orders WINDOW w AS (PARTITION BY o_custkey ORDER BY o_totalprice, o_orderkey)")
def o_win_rank(spark, sf):
    w, p = W.partitionBy("o_custkey").orderBy("o_totalprice", "o_orderkey"), W.partitionBy("o_custkey").orderBy("o_orderpriority")
    rows = _t(spark, sf, "orders", "o_orderkey", "o_custkey", "o_totalprice", "o_orderpriority")
    return rows.select("o_orderkey", *[c.cast("long").alias(n) for c, n in ((F.row_number().over(w), "rn"), (F.rank().over(p), "rk"), (F.dense_rank().over(p), "dr"), (F.ntile(4).over(w), "nt"))])


@query("SELECT o_orderkey, lag(o_orderkey) OVER w AS before, lead(o_orderkey) OVER w AS after, first_value(o_orderkey) OVER w AS first, nth_value(o_orderkey, 2) OVER w AS second, round(percent_rank() OVER w, 6) AS pr, round(cume_dist() OVER w, 6) AS cd FROM orders WINDOW w AS (PARTITION BY o_custkey ORDER BY o_orderdate, o_orderkey)")
def o_win_analytic(spark, sf):
    w = W.partitionBy("o_custkey").orderBy("o_orderdate", "o_orderkey")
    key = "o_orderkey"
    return _t(spark, sf, "orders", key, "o_custkey", "o_orderdate").select(
        key, F.lag(key).over(w).alias("before"), F.lead(key).over(w).alias("after"), F.first(key).over(w).alias("first"), F.nth_value(key, 2).over(w).alias("second"), F.round(F.percent_rank().over(w), 6).alias("pr"), F.round(F.cume_dist().over(w), 6).alias("cd")
    )


@query("SELECT event_id, round(sum(value) OVER (PARTITION BY user_id ORDER BY ts, event_id ROWS BETWEEN 2 PRECEDING AND CURRENT ROW), 4) AS last3, max(value) OVER (PARTITION BY user_id ORDER BY ts, event_id ROWS BETWEEN CURRENT ROW AND UNBOUNDED FOLLOWING) AS tail_max FROM events")
def o_win_frames(spark, sf):
    w = W.partitionBy("user_id").orderBy("ts", "event_id")
    rows = _t(spark, sf, "events", "event_id", "user_id", "ts", "value")
    return rows.select("event_id", F.round(F.sum("value").over(w.rowsBetween(-2, 0)), 4).alias("last3"), F.max("value").over(w.rowsBetween(0, W.unboundedFollowing)).alias("tail_max"))


@query("SELECT o_orderkey, count(*) OVER (PARTITION BY o_custkey ORDER BY o_totalprice RANGE BETWEEN 5000 PRECEDING AND 5000 FOLLOWING) AS near FROM orders")
def o_win_range(spark, sf):
    w = W.partitionBy("o_custkey").orderBy("o_totalprice").rangeBetween(-5000, 5000)
    return _t(spark, sf, "orders", "o_orderkey", "o_custkey", "o_totalprice").select("o_orderkey", F.count("*").over(w).alias("near"))


# -------------------------------------------------------- sorts, limits, sets


@query("SELECT p_partkey, p_retailprice FROM part ORDER BY p_retailprice DESC, p_partkey LIMIT 25")
def o_topk_global(spark, sf):
    return _t(spark, sf, "part", "p_partkey", "p_retailprice").orderBy(F.desc("p_retailprice"), "p_partkey").limit(25)


@query("SELECT o_custkey, o_orderkey FROM orders QUALIFY row_number() OVER (PARTITION BY o_custkey ORDER BY o_totalprice DESC, o_orderkey) <= 3")
def o_topk_group(spark, sf):
    w = W.partitionBy("o_custkey").orderBy(F.desc("o_totalprice"), "o_orderkey")
    return _t(spark, sf, "orders", "o_custkey", "o_orderkey", "o_totalprice").withColumn("no", F.row_number().over(w)).where("no <= 3").select("o_custkey", "o_orderkey")


@query("SELECT o_orderkey FROM orders ORDER BY o_totalprice, o_orderkey LIMIT 20 OFFSET 40")
def o_offset(spark, sf):
    return _t(spark, sf, "orders", "o_orderkey", "o_totalprice").orderBy("o_totalprice", "o_orderkey").offset(40).limit(20).select("o_orderkey")


def _keys(spark, sf):
    return _t(spark, sf, "customer", F.col("c_nationkey").alias("k")), _t(spark, sf, "supplier", F.col("s_nationkey").alias("k"))


_C, _S = "SELECT c_nationkey AS k FROM customer", "SELECT s_nationkey AS k FROM supplier"
for _name, _op, _f in (
    ("union", "UNION", lambda a, b: a.union(b).distinct()), ("union_all", "UNION ALL", lambda a, b: a.unionAll(b)), ("intersect", "INTERSECT", lambda a, b: a.intersect(b)),
    ("intersect_all", "INTERSECT ALL", lambda a, b: a.intersectAll(b)), ("except", "EXCEPT", lambda a, b: a.subtract(b)), ("except_all", "EXCEPT ALL", lambda a, b: a.exceptAll(b)),
):
    query(f"{_C} {_op} {_S}", f"o_{_name}")(lambda spark, sf, f=_f: f(*_keys(spark, sf)))


# ------------------------------------------------------------------ scalars


@query("SELECT p_partkey, upper(p_name) AS u, split_part(p_name, ' ', 1) AS w1, length(p_name) AS n, substr(p_brand, 1, 5) AS b, regexp_replace(p_brand, '[0-9]+', '#') AS m, translate(p_name, 'aeiou', '_____') AS t, md5(p_name) AS h, concat_ws('/', p_brand, p_type) AS c FROM part")
def o_str(spark, sf):
    n = F.col("p_name")
    return _t(spark, sf, "part", "p_partkey", "p_name", "p_brand", "p_type").select(
        "p_partkey", F.upper(n).alias("u"), F.split_part(n, F.lit(" "), F.lit(1)).alias("w1"), F.length(n).cast("long").alias("n"), F.substring("p_brand", 1, 5).alias("b"), F.regexp_replace("p_brand", "[0-9]+", "#").alias("m"), F.translate(n, "aeiou", "_____").alias("t"), F.md5(n.cast("binary")).alias("h"), F.concat_ws("/", "p_brand", "p_type").alias("c")
    )


@query("SELECT o_orderkey, date_trunc('month', o_orderdate)::TIMESTAMP AS m, year(o_orderdate) AS y, dayofyear(o_orderdate) AS d, o_orderdate + INTERVAL 30 DAYS AS due, date_diff('day', o_orderdate, TIMESTAMP '2000-01-01') AS left_days FROM orders")
def o_date(spark, sf):
    d = F.col("o_orderdate")
    return _t(spark, sf, "orders", "o_orderkey", "o_orderdate").select(
        "o_orderkey", F.date_trunc("month", d).cast("timestamp_ntz").alias("m"), F.year(d).cast("long").alias("y"), F.dayofyear(d).cast("long").alias("d"), (d + F.expr("INTERVAL 30 DAYS")).alias("due"), F.datediff(F.lit("2000-01-01").cast("date"), d.cast("date")).cast("long").alias("left_days")
    )


@query("SELECT l_orderkey, l_partkey, l_linenumber, l_suppkey, round(sqrt(l_quantity), 6) AS r, floor(l_extendedprice / 1000)::BIGINT AS k, greatest(l_discount, l_tax) AS g, round(ln(l_quantity + 1), 6) AS l, round(power(l_discount, 2), 8) AS p, l_orderkey % 7 AS m, abs(l_tax - l_discount) AS a FROM lineitem")
def o_math(spark, sf):
    return _t(spark, sf, "lineitem").select(
        "l_orderkey", "l_partkey", "l_linenumber", "l_suppkey", F.round(F.sqrt("l_quantity"), 6).alias("r"), F.floor(F.col("l_extendedprice") / 1000).alias("k"), F.greatest("l_discount", "l_tax").alias("g"), F.round(F.log(F.col("l_quantity") + 1), 6).alias("l"), F.round(F.pow("l_discount", F.lit(2)), 8).alias("p"), F.pmod("l_orderkey", F.lit(7)).alias("m"), F.abs(F.col("l_tax") - F.col("l_discount")).alias("a")
    )


@query("SELECT vec_id, len(embedding)::BIGINT AS n, round(list_sum(list_transform(embedding, lambda x: x::DOUBLE * x::DOUBLE)), 4) AS norm, len(list_filter(embedding, lambda x: x > 0))::BIGINT AS pos, round(list_max(embedding)::DOUBLE, 5) AS top FROM embeddings")
def o_array(spark, sf):
    e = F.col("embedding")
    return _t(spark, sf, "embeddings", "vec_id", "embedding").select(
        "vec_id", F.size(e).cast("long").alias("n"), F.round(F.aggregate(e, F.lit(0.0), lambda a, x: a + x.cast("double") * x.cast("double")), 4).alias("norm"), F.size(F.filter(e, lambda x: x > 0)).cast("long").alias("pos"), F.round(F.array_max(e).cast("double"), 5).alias("top")
    )


@query("SELECT o_custkey, count(DISTINCT o_orderstatus) AS n_keys, string_agg(o_orderstatus || '=' || n, ',' ORDER BY o_orderstatus) AS shown, sum(n)::BIGINT AS total FROM (SELECT o_custkey, o_orderstatus, count(*) AS n FROM orders GROUP BY ALL) GROUP BY ALL")
def o_map(spark, sf):
    n = _t(spark, sf, "orders", "o_custkey", "o_orderstatus").groupBy("o_custkey", "o_orderstatus").agg(F.count("*").alias("n"))
    m = n.groupBy("o_custkey").agg(F.map_from_entries(F.array_sort(F.collect_list(F.struct("o_orderstatus", "n")))).alias("m"))
    shown = F.array_join(F.transform(F.array_sort(F.map_keys("m")), lambda k: F.concat(k, F.lit("="), F.element_at(F.col("m"), k).cast("string"))), ",")
    return m.select("o_custkey", F.size(F.map_keys("m")).cast("long").alias("n_keys"), shown.alias("shown"), F.aggregate(F.map_values("m"), F.lit(0).cast("long"), lambda a, x: a + x).alias("total"))


@query("SELECT event_id, json_extract(props, '$.k')::BIGINT AS k, json_extract_string(props, '$.k') AS ks FROM events")
def o_json(spark, sf):
    return _t(spark, sf, "events", "event_id", "props").select("event_id", F.from_json("props", "k long")["k"].alias("k"), F.get_json_object("props", "$.k").alias("ks"))


@query("WITH RECURSIVE up(key, cur, steps) AS (SELECT o_orderkey, o_orderkey, 0::BIGINT FROM orders WHERE o_orderkey < 50 UNION ALL SELECT key, cur // 2, steps + 1 FROM up WHERE cur > 1) SELECT key, max(steps) AS steps FROM up GROUP BY key")
def o_recursive(spark, sf):
    name = f"roots_{uuid.uuid4().hex}"
    _t(spark, sf, "orders", "o_orderkey").where("o_orderkey < 50").createOrReplaceTempView(name)
    return spark.sql(f"WITH RECURSIVE up(key, at, steps) AS (SELECT o_orderkey, o_orderkey, 0L FROM {name} UNION ALL SELECT key, at div 2, steps + 1 FROM up WHERE at > 1) SELECT key, max(steps) AS steps FROM up GROUP BY key")


# ----------------------------------------------------------- user functions


@query("SELECT p_partkey, round(levenshtein(p_name, 'red widget')::DOUBLE / greatest(length(p_name), 10), 6) AS udf, round(levenshtein(p_name, 'red widget')::DOUBLE / greatest(length(p_name), 10), 6) AS builtin FROM part")
def o_udf(spark, sf):
    """A vectorised user function beside the built-in expression it must equal."""
    from .operators.baselines import _levenshtein

    @F.pandas_udf("double")
    def far(name: pd.Series) -> pd.Series:
        return name.map(lambda n: _levenshtein(n, "red widget") / max(len(n), 10))

    return _t(spark, sf, "part", "p_partkey", "p_name").where("p_name is not null").select("p_partkey", F.round(far("p_name"), 6).alias("udf"), F.round(edit(F.col("p_name"), F.lit("red widget")), 6).alias("builtin"))


@query("SELECT page_id, (i - 1)::BIGINT AS no, l[i] AS href FROM (SELECT page_id, l, unnest(range(1, len(l) + 1)) AS i FROM (SELECT page_id, regexp_extract_all(html, '<a href=\"([^\"]*)\">', 1) AS l FROM pages WHERE html IS NOT NULL))")
def o_udtf(spark, sf):
    """A table function over pages: the links of each, in order."""
    import re

    from pyspark.sql.functions import udtf

    @udtf(returnType="no: bigint, href: string")
    class Links:
        def eval(self, html: str):
            for no, href in enumerate(re.findall(r'<a href="([^"]*)">', html)):
                yield no, href

    rows = _t(spark, sf, "pages", "page_id", "html").where("html is not null")
    return rows.lateralJoin(Links(F.col("html").outer())).select("page_id", "no", "href")


@query("SELECT o_custkey, count(*) AS n, round(max(o_totalprice) - min(o_totalprice), 2) AS spread FROM orders GROUP BY ALL")
def o_grouped_map(spark, sf):
    def run(key, pdf: pd.DataFrame) -> pd.DataFrame:
        return pd.DataFrame({"o_custkey": [key[0]], "n": [len(pdf)], "spread": [round(float(pdf["o_totalprice"].max() - pdf["o_totalprice"].min()), 2)]})

    return _t(spark, sf, "orders", "o_custkey", "o_totalprice").groupBy("o_custkey").applyInPandas(run, "o_custkey long, n long, spread double")


@query("SELECT p_partkey, p_name, p_size FROM part")
def o_roundtrip_formats(spark, sf):
    """Written as parquet, json, csv and orc and read again; rows that all four kept alike."""
    rows, base = _t(spark, sf, "part", "p_partkey", "p_name", "p_size"), f"{shared_dir(spark)}/formats-{uuid.uuid4().hex}"
    out = None
    for fmt in ("parquet", "json", "csv", "orc"):
        sources.write(rows, fmt, f"{base}/{fmt}")
        back = sources.models(spark, f"{base}/{fmt}", fmt, rows.schema)
        out = back if out is None else out.intersectAll(back)
    return out
