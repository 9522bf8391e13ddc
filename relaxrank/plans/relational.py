"""The general operators that users of the methods need, each as a query over the given tables with its SQL."""

from __future__ import annotations

from pyspark.sql import DataFrame, Window
from pyspark.sql import functions as F

from relaxrank.operators import joins
from relaxrank.registry import register
from relaxrank.sources.relations import table
from relaxrank.streaming import counters

# --- scans and filters ---


@register("scan_pushdown", "SELECT l_orderkey, l_linenumber, l_quantity FROM lineitem WHERE l_returnflag = 'R' AND l_quantity >= 45")
def scan_pushdown(spark, d) -> DataFrame:
    rows = table(spark, d, "lineitem").where((F.col("l_returnflag") == "R") & (F.col("l_quantity") >= 45))
    return rows.select("l_orderkey", "l_linenumber", "l_quantity")


@register("json_props", "SELECT event_type, CAST(regexp_extract(props, '\"k\": *(-?[0-9]+)', 1) AS BIGINT) AS k, count(*) AS cnt FROM events GROUP BY ALL")
def json_props(spark, d) -> DataFrame:
    k = F.from_json("props", "k long")["k"].alias("k")
    return table(spark, d, "events").select("event_type", k).groupBy("event_type", "k").agg(F.count("*").alias("cnt"))


# --- joins ---


@register(
    "join_star",
    """SELECT c_mktsegment AS segment, p_type AS kind, count(*) AS cnt, CAST(sum(CAST(l_extendedprice AS DECIMAL(18,2))) AS DOUBLE) AS total
  FROM lineitem JOIN orders ON l_orderkey = o_orderkey JOIN customer ON o_custkey = c_custkey JOIN part ON l_partkey = p_partkey GROUP BY ALL""",
)
def join_star(spark, d) -> DataFrame:
    lines = table(spark, d, "lineitem").join(table(spark, d, "orders"), F.col("l_orderkey") == F.col("o_orderkey"))
    lines = lines.join(table(spark, d, "customer"), F.col("o_custkey") == F.col("c_custkey"))
    lines = lines.join(table(spark, d, "part"), F.col("l_partkey") == F.col("p_partkey"))
    total = F.sum(F.col("l_extendedprice").cast("decimal(18,2)")).cast("double").alias("total")
    return lines.groupBy(F.col("c_mktsegment").alias("segment"), F.col("p_type").alias("kind")).agg(F.count("*").alias("cnt"), total)


@register("join_semi", "SELECT c_custkey FROM customer WHERE c_custkey IN (SELECT o_custkey FROM orders WHERE o_orderstatus = 'P')")
def join_semi(spark, d) -> DataFrame:
    some = table(spark, d, "orders").where("o_orderstatus = 'P'")
    return table(spark, d, "customer").join(some, F.col("c_custkey") == F.col("o_custkey"), "left_semi").select("c_custkey")


@register("join_anti", "SELECT c_custkey FROM customer c WHERE NOT EXISTS (SELECT 1 FROM orders WHERE o_custkey = c_custkey AND o_orderstatus = 'P')")
def join_anti(spark, d) -> DataFrame:
    some = table(spark, d, "orders").where("o_orderstatus = 'P'")
    return table(spark, d, "customer").join(some, F.col("c_custkey") == F.col("o_custkey"), "left_anti").select("c_custkey")


@register("join_outer_nulls", "SELECT d.doc_id, quality, toxic FROM documents d LEFT JOIN labels USING (doc_id)")
def join_outer_nulls(spark, d) -> DataFrame:
    return table(spark, d, "documents").select("doc_id").join(table(spark, d, "labels"), "doc_id", "left").select("doc_id", "quality", "toxic")


@register("join_skewed", "SELECT lang, count(*) AS cnt, count(quality) AS judged FROM documents LEFT JOIN labels USING (doc_id) GROUP BY 1")
def join_skewed(spark, d) -> DataFrame:
    """A join whose left side is salted, so that a hot key is dealt to many tasks."""
    both = joins.salted(table(spark, d, "documents").select("doc_id", "lang"), table(spark, d, "labels"), "doc_id", 4, "left")
    return both.groupBy("lang").agg(F.count("*").alias("cnt"), F.count("quality").alias("judged"))


@register(
    "join_range_band",
    """SELECT a.p_brand AS brand, count(*) AS pairs FROM part a JOIN part b
  ON a.p_brand = b.p_brand AND a.p_partkey < b.p_partkey AND abs(a.p_retailprice - b.p_retailprice) <= 0.5 GROUP BY 1""",
)
def join_range_band(spark, d) -> DataFrame:
    part = table(spark, d, "part").select("p_partkey", "p_brand", "p_retailprice")
    near = joins.band(part, part, "p_brand", "p_retailprice", 0.5)
    return near.where("l.p_partkey < r.p_partkey").groupBy(F.col("l.p_brand").alias("brand")).agg(F.count("*").alias("pairs"))


@register(
    "join_asof_events",
    """SELECT event_id, view_id FROM (SELECT p.event_id, v.event_id AS view_id, row_number() OVER (PARTITION BY p.event_id ORDER BY v.ts DESC NULLS LAST, v.event_id DESC) AS r
  FROM (SELECT * FROM events WHERE event_type = 'purchase') p LEFT JOIN (SELECT * FROM events WHERE event_type = 'view') v
  ON v.user_id = p.user_id AND (v.ts < p.ts OR (v.ts = p.ts AND v.event_id < p.event_id))) WHERE r = 1""",
)
def join_asof_events(spark, d) -> DataFrame:
    return joins.latest_before(table(spark, d, "events"), "user_id", ["ts", "event_id"], "event_type", "purchase", "view", "event_id").select("event_id", F.col("latest").alias("view_id"))


@register(
    "join_interval_events",
    """SELECT p.user_id, count(*) AS pairs FROM events p JOIN events v ON p.user_id = v.user_id AND p.event_type = 'purchase' AND v.event_type = 'view'
  AND v.ts <= p.ts AND v.ts >= p.ts - INTERVAL 1 DAY GROUP BY 1""",
)
def join_interval_events(spark, d) -> DataFrame:
    events = table(spark, d, "events").select("user_id", "event_type", "ts")
    bought = events.where("event_type = 'purchase'").withColumn("day", F.to_date("ts")).alias("p")
    seen = events.where("event_type = 'view'").withColumn("day", F.explode(F.array(F.to_date("ts"), F.date_add(F.to_date("ts"), 1)))).alias("v")
    within = F.expr("v.ts <= p.ts AND v.ts >= p.ts - INTERVAL 1 DAY")
    both = bought.join(seen, F.expr("p.user_id = v.user_id AND p.day = v.day") & within)
    return both.groupBy("p.user_id").agg(F.count("*").alias("pairs"))


# --- aggregations ---

_BY = "SELECT p_brand AS brand, p_type AS kind, count(*) AS cnt FROM part GROUP BY "


def _facets(spark, d) -> DataFrame:
    return table(spark, d, "part").select(F.col("p_brand").alias("brand"), F.col("p_type").alias("kind"))


@register("agg_cube", _BY + "CUBE (p_brand, p_type)")
def agg_cube(spark, d) -> DataFrame:
    return _facets(spark, d).cube("brand", "kind").agg(F.count("*").alias("cnt"))


@register("agg_rollup", _BY + "ROLLUP (p_brand, p_type)")
def agg_rollup(spark, d) -> DataFrame:
    return _facets(spark, d).rollup("brand", "kind").agg(F.count("*").alias("cnt"))


@register("agg_grouping_sets", _BY + "GROUPING SETS ((p_brand), (p_type))")
def agg_grouping_sets(spark, d) -> DataFrame:
    df = _facets(spark, d)
    return df.groupingSets([[df.brand], [df.kind]], df.brand, df.kind).agg(F.count("*").alias("cnt"))


@register("agg_distinct", "SELECT p_type AS kind, count(DISTINCT p_brand) AS brands, count(DISTINCT p_size) AS sizes FROM part GROUP BY 1")
def agg_distinct(spark, d) -> DataFrame:
    return table(spark, d, "part").groupBy(F.col("p_type").alias("kind")).agg(F.count_distinct("p_brand").alias("brands"), F.count_distinct("p_size").alias("sizes"))


@register("agg_approx_distinct", "SELECT l_returnflag, count(DISTINCT l_partkey) AS parts, 1 AS near FROM lineitem GROUP BY 1")
def agg_approx_distinct(spark, d) -> DataFrame:
    """Exact counts, and whether sketches with a standard error of 2 % come within a tenth of them."""
    both = table(spark, d, "lineitem").groupBy("l_returnflag").agg(F.count_distinct("l_partkey").alias("parts"), F.approx_count_distinct("l_partkey", 0.02).alias("about"))
    return both.select("l_returnflag", "parts", (F.abs(F.col("about") - F.col("parts")) <= 0.1 * F.col("parts")).cast("int").alias("near"))


@register(
    "agg_moments",
    "SELECT p_brand AS brand, round(avg(p_size), 6) AS mean, round(stddev_pop(p_size), 6) AS sd, round(coalesce(corr(p_size, p_retailprice), 0), 4) AS r FROM part GROUP BY 1",
)
def agg_moments(spark, d) -> DataFrame:
    r = F.round(F.coalesce(F.corr("p_size", "p_retailprice"), F.lit(0.0)), 4)
    return table(spark, d, "part").groupBy(F.col("p_brand").alias("brand")).agg(F.round(F.avg("p_size"), 6).alias("mean"), F.round(F.stddev_pop("p_size"), 6).alias("sd"), r.alias("r"))


@register("agg_salted", "SELECT event_type, count(*) AS cnt, max(event_id) AS last_id FROM events GROUP BY 1")
def agg_salted(spark, d) -> DataFrame:
    """Two phases, the first by key and salt, for aggregates without a partial form that is small enough."""
    salted = table(spark, d, "events").groupBy("event_type", F.pmod(F.xxhash64("event_id"), F.lit(16)).alias("salt")).agg(F.count("*").alias("c"), F.max("event_id").alias("m"))
    return salted.groupBy("event_type").agg(F.sum("c").alias("cnt"), F.max("m").alias("last_id"))


@register(
    "pivot_flags",
    "SELECT l_linestatus AS status, " + ", ".join(f"count(*) FILTER (l_returnflag = '{f}') AS {f.lower()}" for f in "ANR") + " FROM lineitem GROUP BY 1",
)
def pivot_flags(spark, d) -> DataFrame:
    wide = table(spark, d, "lineitem").groupBy(F.col("l_linestatus").alias("status")).pivot("l_returnflag", ["A", "N", "R"]).count()
    return wide.select("status", *[F.coalesce(F.col(f), F.lit(0)).alias(f.lower()) for f in "ANR"])


# --- windows ---

@register(
    "win_ranking",
    """SELECT c_custkey, row_number() OVER w AS rn, dense_rank() OVER w AS dr, ntile(4) OVER w AS quarter, round(percent_rank() OVER w, 6) AS pr, round(cume_dist() OVER w, 6) AS cd
  FROM customer WINDOW w AS (PARTITION BY c_mktsegment ORDER BY c_acctbal DESC, c_custkey)""",
)
def win_ranking(spark, d) -> DataFrame:
    by = Window.partitionBy("c_mktsegment").orderBy(F.desc("c_acctbal"), "c_custkey")
    return table(spark, d, "customer").select(
        "c_custkey", F.row_number().over(by).alias("rn"), F.dense_rank().over(by).alias("dr"), F.ntile(4).over(by).alias("quarter"),
        F.round(F.percent_rank().over(by), 6).alias("pr"), F.round(F.cume_dist().over(by), 6).alias("cd"),
    )


@register(
    "win_running",
    """SELECT o_orderkey, CAST(sum(CAST(o_totalprice AS DECIMAL(18,2))) OVER (w ROWS UNBOUNDED PRECEDING) AS DOUBLE) AS running,
  lag(o_orderkey) OVER w AS before, count(*) OVER (w ROWS BETWEEN 2 PRECEDING AND CURRENT ROW) AS moving
  FROM orders WINDOW w AS (PARTITION BY o_custkey ORDER BY o_orderkey)""",
)
def win_running(spark, d) -> DataFrame:
    by = Window.partitionBy("o_custkey").orderBy("o_orderkey")
    total = F.sum(F.col("o_totalprice").cast("decimal(18,2)")).over(by.rowsBetween(Window.unboundedPreceding, 0))
    return table(spark, d, "orders").select("o_orderkey", total.cast("double").alias("running"), F.lag("o_orderkey").over(by).alias("before"), F.count("*").over(by.rowsBetween(-2, 0)).alias("moving"))


@register("win_range_frame", "SELECT p_partkey, count(*) OVER (PARTITION BY p_brand ORDER BY p_retailprice RANGE BETWEEN 2 PRECEDING AND 2 FOLLOWING) AS near FROM part")
def win_range_frame(spark, d) -> DataFrame:
    near = F.count("*").over(Window.partitionBy("p_brand").orderBy("p_retailprice").rangeBetween(-2, 2))
    return table(spark, d, "part").select("p_partkey", near.alias("near"))


@register("topk_per_group", "SELECT p_brand AS brand, p_partkey FROM (SELECT *, row_number() OVER (PARTITION BY p_brand ORDER BY p_retailprice DESC, p_partkey) AS r FROM part) WHERE r <= 3")
def topk_per_group(spark, d) -> DataFrame:
    place = F.row_number().over(Window.partitionBy("p_brand").orderBy(F.desc("p_retailprice"), "p_partkey"))
    return table(spark, d, "part").withColumn("r", place).where("r <= 3").select(F.col("p_brand").alias("brand"), "p_partkey")


# --- set operations ---


def _two(spark, d) -> tuple[DataFrame, DataFrame]:
    part = table(spark, d, "part")
    return part.where("p_size > 25").select("p_brand", "p_type"), part.where("p_retailprice > 950").select("p_brand", "p_type")


_A, _B = "SELECT p_brand, p_type FROM part WHERE p_size > 25", "SELECT p_brand, p_type FROM part WHERE p_retailprice > 950"


@register("set_union", f"{_A} UNION {_B}")
def set_union(spark, d) -> DataFrame:
    a, b = _two(spark, d)
    return a.unionByName(b).distinct()


@register("set_intersect_all", f"{_A} INTERSECT ALL {_B}")
def set_intersect_all(spark, d) -> DataFrame:
    a, b = _two(spark, d)
    return a.intersectAll(b)


@register("set_except_all", f"{_A} EXCEPT ALL {_B}")
def set_except_all(spark, d) -> DataFrame:
    a, b = _two(spark, d)
    return a.exceptAll(b)


# --- scalar functions ---


@register(
    "fn_string",
    """SELECT p_partkey, upper(p_name) AS up, length(p_name)::INT AS n, levenshtein(p_brand, 'Brand#11')::INT AS far, split_part(p_name, ' ', 1) AS head,
  lpad(p_size::VARCHAR, 4, '0') AS padded, replace(p_type, ' ', '_') AS joined FROM part""",
)
def fn_string(spark, d) -> DataFrame:
    return table(spark, d, "part").select(
        "p_partkey", F.upper("p_name").alias("up"), F.length("p_name").alias("n"), F.levenshtein("p_brand", F.lit("Brand#11")).alias("far"),
        F.substring_index("p_name", " ", 1).alias("head"), F.lpad(F.col("p_size").cast("string"), 4, "0").alias("padded"), F.regexp_replace("p_type", " ", "_").alias("joined"),
    )


@register("fn_math", "SELECT p_partkey, round(ln(p_retailprice), 6) AS ln, round(sqrt(p_size), 6) AS root, floor(p_retailprice)::BIGINT AS low, greatest(p_size, 25) AS g, p_size % 7 AS m FROM part")
def fn_math(spark, d) -> DataFrame:
    return table(spark, d, "part").select(
        "p_partkey", F.round(F.ln("p_retailprice"), 6).alias("ln"), F.round(F.sqrt("p_size"), 6).alias("root"), F.floor("p_retailprice").alias("low"),
        F.greatest("p_size", F.lit(25)).alias("g"), F.pmod("p_size", F.lit(7)).alias("m"),
    )


@register(
    "fn_date",
    """SELECT year(o_orderdate)::INT AS y, quarter(o_orderdate)::INT AS q, strftime(date_trunc('month', o_orderdate), '%Y-%m-%d') AS month, count(*) AS cnt,
  max(date_diff('day', DATE '2000-01-01', o_orderdate::DATE))::INT AS days FROM orders GROUP BY 1, 2, 3""",
)
def fn_date(spark, d) -> DataFrame:
    at = F.col("o_orderdate")
    days = F.max(F.date_diff(at.cast("date"), F.lit("2000-01-01").cast("date"))).alias("days")
    return table(spark, d, "orders").groupBy(F.year(at).alias("y"), F.quarter(at).alias("q"), F.date_format(F.trunc(at, "month"), "yyyy-MM-dd").alias("month")).agg(F.count("*").alias("cnt"), days)


@register("fn_array", "SELECT o_custkey, string_agg(DISTINCT o_orderpriority, ',' ORDER BY o_orderpriority) AS kinds, count(DISTINCT o_orderpriority)::INT AS n FROM orders GROUP BY 1")
def fn_array(spark, d) -> DataFrame:
    kinds = F.array_sort(F.collect_set("o_orderpriority"))
    return table(spark, d, "orders").groupBy("o_custkey").agg(kinds.alias("k")).select("o_custkey", F.array_join("k", ",").alias("kinds"), F.size("k").alias("n"))


@register("fn_map", "SELECT p_brand AS brand, p_type AS kind, 2 * count(*) AS twice FROM part GROUP BY 1, 2")
def fn_map(spark, d) -> DataFrame:
    counts = table(spark, d, "part").groupBy("p_brand", "p_type").agg(F.count("*").alias("c"))
    maps = counts.groupBy(F.col("p_brand").alias("brand")).agg(F.map_from_entries(F.collect_list(F.struct("p_type", "c"))).alias("m"))
    return maps.select("brand", F.explode(F.transform_values("m", lambda _, c: 2 * c)).alias("kind", "twice"))


@register("text_tokens", "SELECT lang, count(*) AS docs, sum(len(regexp_extract_all(coalesce(text, ''), '[a-z]+')))::BIGINT AS tokens FROM documents GROUP BY 1")
def text_tokens(spark, d) -> DataFrame:
    n = F.size(F.regexp_extract_all(F.coalesce("text", F.lit("")), F.lit("[a-z]+"), F.lit(0)))
    return table(spark, d, "documents").groupBy("lang").agg(F.count("*").alias("docs"), F.sum(n).alias("tokens"))


# --- streams ---


@register("stream_sliding", "SELECT event_type, CAST(time_bucket(INTERVAL 1 HOUR, ts) - to_hours(k::INT) AS VARCHAR) AS start, count(*) AS cnt FROM events, range(2) r(k) GROUP BY ALL")
def stream_sliding(spark, d) -> DataFrame:
    return counters.sliding(spark, d)


@register(
    "stream_session",
    """WITH e AS (SELECT user_id, ts, lag(ts) OVER (PARTITION BY user_id ORDER BY ts) AS p FROM events),
  s AS (SELECT user_id, ts, sum(CASE WHEN p IS NULL OR ts > p + INTERVAL 30 MINUTE THEN 1 ELSE 0 END) OVER (PARTITION BY user_id ORDER BY ts) AS n FROM e)
  SELECT user_id, cnt, count(*) AS sessions FROM (SELECT user_id, n, count(*) AS cnt FROM s GROUP BY 1, 2) GROUP BY 1, 2""",
)
def stream_session(spark, d) -> DataFrame:
    return counters.sessions(spark, d).groupBy("user_id", "cnt").agg(F.count("*").alias("sessions"))


@register("stream_dedup", "SELECT event_type, count(DISTINCT event_id) AS cnt FROM events GROUP BY 1")
def stream_dedup(spark, d) -> DataFrame:
    return counters.dedup(spark, d).groupBy("event_type").agg(F.count("*").alias("cnt"))


@register("stream_moments", "SELECT event_type AS value, count(*) AS n, round(stddev_pop(value), 4) AS sd FROM events GROUP BY 1")
def stream_moments(spark, d) -> DataFrame:
    """Spread from counts, sums and sums of squares, as a stream keeps them."""
    spread = F.sqrt(F.greatest(F.col("s2") / F.col("n") - F.pow(F.col("s1") / F.col("n"), 2), F.lit(0.0)))
    return counters.moments(spark, d).select("value", "n", F.round(spread, 4).alias("sd"))
