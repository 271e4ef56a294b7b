"""Queries of the operators around the searches, over a plain match table that SQL can rebuild.

Supplier-days whose best price is above 90,000 stand for matches here.
"""

from __future__ import annotations

from pyspark.sql import DataFrame
from pyspark.sql import Window as W
from pyspark.sql import functions as F

from . import series, sqltext
from .functions import sqlfuncs, tablefuncs
from .operators import intervals, regular
from .plans import settle
from .series import table
from .sources import io
from .windows import chunk_points, extract_windows

QUERIES: dict = {}
ORACLES: dict = {}


def query(sql: str | None = None):
    def keep(f):
        QUERIES[f.__name__] = f
        if sql is not None:
            ORACLES[f.__name__] = sql
        return f

    return keep


def _ord(spark, d) -> DataFrame:
    return table(spark, d, "orders").select("o_orderkey", "o_custkey", F.round(F.col("o_totalprice") * 100).cast("bigint").alias("c"), "o_orderdate", "o_orderpriority")


def _match(spark, d) -> DataFrame:
    """(series_id, pos, c): the supplier-days whose best price is above 90,000."""
    p = series.supplier_high(spark, d).withColumn("c", F.round(F.col("value") * 100).cast("bigint"))
    return p.filter("value > 90000").select("series_id", F.col("pos").cast("bigint").alias("pos"), "c")


_M = f"WITH {sqltext.SUPPLIER_HIGH}, t AS MATERIALIZED (SELECT series_id, pos, CAST(round(value * 100) AS BIGINT) AS c FROM p WHERE value > 90000)"


@query(f"{_M} SELECT series_id, pos, c, s_name, n_name, r_name FROM t JOIN supplier ON s_suppkey = series_id JOIN nation ON n_nationkey = s_nationkey JOIN region ON r_regionkey = n_regionkey")
def join_match_supplier(spark, d):
    s, n, r = (table(spark, d, x) for x in ("supplier", "nation", "region"))
    named = s.join(F.broadcast(n), s.s_nationkey == n.n_nationkey).join(F.broadcast(r), F.col("n_regionkey") == F.col("r_regionkey"))  # nations and regions of the world
    return _match(spark, d).join(named, F.col("series_id") == F.col("s_suppkey")).select("series_id", "pos", "c", "s_name", "n_name", "r_name")


@query(f"{_M} SELECT DISTINCT s_suppkey, s_name FROM supplier WHERE EXISTS (SELECT 1 FROM t WHERE series_id = s_suppkey)")
def semi_matched(spark, d):
    return table(spark, d, "supplier").join(_match(spark, d), F.col("s_suppkey") == F.col("series_id"), "left_semi").select("s_suppkey", "s_name").distinct()


@query("WITH big AS (SELECT DISTINCT o_custkey FROM orders WHERE o_totalprice > 200000) SELECT c_custkey, c_name FROM customer WHERE c_custkey NOT IN (SELECT o_custkey FROM big)")
def anti_unmatched(spark, d):
    big = _ord(spark, d).filter("c > 20000000").select("o_custkey")
    return table(spark, d, "customer").join(big, F.col("c_custkey") == F.col("o_custkey"), "left_anti").select("c_custkey", "c_name")


@query(f"{_M} SELECT s_suppkey, count(series_id) AS matches FROM supplier LEFT JOIN t ON series_id = s_suppkey GROUP BY s_suppkey")
def outer_query_counts(spark, d):
    return table(spark, d, "supplier").join(_match(spark, d), F.col("s_suppkey") == F.col("series_id"), "left").groupBy("s_suppkey").agg(F.count("series_id").alias("matches"))


@query(f"{_M}, a AS (SELECT * FROM t WHERE pos % 3 > 0), b AS (SELECT * FROM t WHERE pos % 3 < 2) SELECT coalesce(a.series_id, b.series_id) AS series_id, coalesce(a.pos, b.pos) AS pos, a.c IS NOT NULL AS in_a, b.c IS NOT NULL AS in_b FROM a FULL JOIN b ON a.series_id = b.series_id AND a.pos = b.pos")
def full_compare(spark, d):
    m = _match(spark, d)
    a, b = m.filter("pos % 3 > 0").withColumnRenamed("c", "ca"), m.filter("pos % 3 < 2").withColumnRenamed("c", "cb")
    return a.join(b, ["series_id", "pos"], "full").select("series_id", "pos", F.col("ca").isNotNull().alias("in_a"), F.col("cb").isNotNull().alias("in_b"))


@query(f"{_M}, p2 AS (SELECT series_id, pos, CAST(round(value * 100) AS BIGINT) AS c FROM p) SELECT t.series_id, t.pos, sum(p2.c)::BIGINT AS around, count(*) AS n FROM t JOIN p2 ON p2.series_id = t.series_id AND p2.pos BETWEEN t.pos AND t.pos + 4 GROUP BY t.series_id, t.pos")
def range_join_window_points(spark, d):
    p = series.supplier_high(spark, d).select("series_id", F.col("pos").cast("bigint").alias("at"), F.round(F.col("value") * 100).cast("bigint").alias("v"))
    out = intervals.range_join(_match(spark, d), p, "series_id", "pos", "at", 5)
    return out.groupBy("series_id", "pos").agg(F.sum("v").alias("around"), F.count(F.lit(1)).alias("n"))


@query(f"{_M} SELECT a.series_id, a.pos AS first, b.pos AS second FROM t a JOIN t b ON a.series_id = b.series_id AND a.pos < b.pos AND b.pos < a.pos + 16")
def interval_overlap(spark, d):
    return intervals.overlapping(_match(spark, d), 16)


@query(f"""{_M}, o AS (SELECT series_id, pos, pos - lag(pos) OVER (PARTITION BY series_id ORDER BY pos) AS gap FROM t),
g AS (SELECT *, sum(CASE WHEN gap IS NULL OR gap >= 16 THEN 1 ELSE 0 END) OVER (PARTITION BY series_id ORDER BY pos) AS run FROM o)
SELECT series_id, run::BIGINT AS run, min(pos) AS first, max(pos) AS last, count(*) AS matches FROM g GROUP BY series_id, run""")
def trim_overlaps(spark, d):
    return intervals.runs(_match(spark, d), 16)


@query("""WITH h AS (SELECT user_id, unnest(generate_series(date_trunc('day', min(ts)), date_trunc('day', max(ts)), INTERVAL 1 DAY)) AS t FROM events GROUP BY user_id)
SELECT h.user_id, epoch(h.t)::BIGINT AS t, (SELECT e.event_id FROM events e WHERE e.user_id = h.user_id AND e.ts <= h.t ORDER BY e.ts DESC LIMIT 1) AS event_id FROM h""")
def asof_daily(spark, d):
    e = table(spark, d, "events").select("user_id", F.col("ts").cast("timestamp").alias("ts"), "event_id")
    grid = e.groupBy("user_id").agg(F.date_trunc("day", F.min("ts")).alias("lo"), F.date_trunc("day", F.max("ts")).alias("hi"))
    grid = grid.select("user_id", F.explode(F.expr("sequence(lo, hi, interval 1 day)")).alias("ts"))
    out = regular.asof(grid, e, "user_id", "ts", ["event_id"])
    return out.select("user_id", F.unix_timestamp("ts").alias("t"), "event_id")


@query(f"""{_M} SELECT series_id, count(*) AS n, min(c) AS least, max(c) AS most, sum(c)::BIGINT AS total, count(DISTINCT pos % 7) AS days, arg_min(pos, (c, pos)) AS at_least, arg_max(pos, (c, pos)) AS at_most FROM t GROUP BY series_id""")
def agg_match_stats(spark, d):
    key = F.struct("c", "pos")
    return _match(spark, d).groupBy("series_id").agg(
        F.count(F.lit(1)).alias("n"), F.min("c").alias("least"), F.max("c").alias("most"), F.sum("c").alias("total"), F.count_distinct(F.col("pos") % 7).alias("days"),
        F.min_by("pos", key).alias("at_least"), F.max_by("pos", key).alias("at_most"),
    )


@query(f"{_M} SELECT r_name, n_name, s_name, count(*) AS n FROM t JOIN supplier ON s_suppkey = series_id JOIN nation ON n_nationkey = s_nationkey JOIN region ON r_regionkey = n_regionkey GROUP BY ROLLUP (r_name, n_name, s_name)")
def rollup_matches(spark, d):
    return join_match_supplier(spark, d).rollup("r_name", "n_name", "s_name").agg(F.count(F.lit(1)).alias("n"))


@query("SELECT event_type, user_id % 3 AS part, count(*) AS n FROM events GROUP BY CUBE (event_type, user_id % 3)")
def cube_events(spark, d):
    e = table(spark, d, "events").select("event_type", (F.col("user_id") % 3).alias("part"))
    return e.cube("event_type", "part").agg(F.count(F.lit(1)).alias("n"))


@query("SELECT event_type, user_id % 3 AS part, count(*) AS n FROM events GROUP BY GROUPING SETS ((event_type), (user_id % 3), ())")
def groupingsets_events(spark, d):
    e = table(spark, d, "events").select("event_type", (F.col("user_id") % 3).alias("part"))
    return e.groupingSets([["event_type"], ["part"], []], "event_type", "part").agg(F.count(F.lit(1)).alias("n"))


@query("SELECT o_custkey, count(*) FILTER (o_orderpriority LIKE '1%') AS urgent, count(*) FILTER (o_orderpriority LIKE '5%') AS low FROM orders GROUP BY o_custkey")
def pivot_priorities(spark, d):
    o = _ord(spark, d).select("o_custkey", F.substring("o_orderpriority", 1, 1).alias("p"))
    out = o.groupBy("o_custkey").pivot("p", ["1", "5"]).agg(F.count(F.lit(1)))
    return out.select("o_custkey", F.coalesce("1", F.lit(0)).alias("urgent"), F.coalesce("5", F.lit(0)).alias("low"))


_WIN = "PARTITION BY o_custkey ORDER BY c DESC, o_orderkey"
_O = "WITH o AS (SELECT o_orderkey, o_custkey, CAST(round(o_totalprice * 100) AS BIGINT) AS c, o_orderdate, o_orderpriority FROM orders)"


@query(f"{_O} SELECT o_orderkey, row_number() OVER w AS rn, rank() OVER w AS rk, dense_rank() OVER w AS dr, ntile(4) OVER w AS nt, lag(c) OVER w AS before, lead(c) OVER w AS after, first_value(c) OVER w AS top, sum(c) OVER (w ROWS BETWEEN 2 PRECEDING AND CURRENT ROW)::BIGINT AS three FROM o WINDOW w AS ({_WIN})")
def win_rank_orders(spark, d):
    w = W.partitionBy("o_custkey").orderBy(F.desc("c"), "o_orderkey")
    return _ord(spark, d).select(
        "o_orderkey", F.row_number().over(w).cast("bigint").alias("rn"), F.rank().over(w).cast("bigint").alias("rk"), F.dense_rank().over(w).cast("bigint").alias("dr"), F.ntile(4).over(w).cast("bigint").alias("nt"),
        F.lag("c").over(w).alias("before"), F.lead("c").over(w).alias("after"), F.first("c").over(w).alias("top"), F.sum("c").over(w.rowsBetween(-2, 0)).alias("three"),
    )


@query(f"{_O} SELECT o_custkey, o_orderkey, c FROM o QUALIFY row_number() OVER ({_WIN}) <= 3")
def topk_per_query(spark, d):
    w = W.partitionBy("o_custkey").orderBy(F.desc("c"), "o_orderkey")
    return _ord(spark, d).withColumn("rn", F.row_number().over(w)).filter("rn <= 3").select("o_custkey", "o_orderkey", "c")


@query(f"WITH {sqltext.EVENT_USER} SELECT series_id, pos, (floor((value - lag(value) OVER (PARTITION BY series_id ORDER BY pos)) * 1000 + 0.5) / 1000)::DOUBLE AS step FROM p QUALIFY pos > 0")
def returns_events(spark, d):
    out = regular.returns(series.event_user(spark, d))
    return out.filter("pos > 0").select("series_id", F.col("pos").cast("bigint").alias("pos"), (F.floor(F.col("value") * 1000 + 0.5) / F.lit(1000.0)).alias("step"))


@query("""WITH m AS (SELECT o_custkey, date_trunc('month', o_orderdate) AS m, sum(CAST(round(o_totalprice * 100) AS BIGINT))::BIGINT AS c FROM orders GROUP BY ALL),
g AS (SELECT o_custkey, unnest(generate_series(min(m), max(m), INTERVAL 1 MONTH)) AS m FROM m GROUP BY o_custkey)
SELECT g.o_custkey AS series_id, year(g.m) * 12 + month(g.m) AS month, last_value(m.c IGNORE NULLS) OVER (PARTITION BY g.o_custkey ORDER BY g.m) AS held, coalesce(m.c, 0) AS zeroed FROM g LEFT JOIN m ON g.o_custkey = m.o_custkey AND g.m = m.m""")
def fill_gaps(spark, d):
    m = _ord(spark, d).groupBy(F.col("o_custkey").alias("series_id"), F.date_trunc("month", F.col("o_orderdate").cast("timestamp")).alias("ts")).agg(F.sum("c").alias("value"))
    out = regular.fill(m, "interval 1 month", "locf").join(regular.fill(m, "interval 1 month", "zero").withColumnRenamed("value", "zeroed"), ["series_id", "ts"])
    return out.select("series_id", (F.year("ts") * 12 + F.month("ts")).cast("bigint").alias("month"), F.col("value").alias("held"), "zeroed")


@query("SELECT user_id AS series_id, epoch(time_bucket(INTERVAL 6 HOUR, ts))::BIGINT AS t, sum(CAST(round(value * 100) AS BIGINT))::BIGINT AS c FROM events GROUP BY ALL")
def resample_events(spark, d):
    e = table(spark, d, "events").select(F.col("user_id").alias("series_id"), F.col("ts").cast("timestamp").alias("ts"), series.cents("value").alias("value"))
    return regular.resample(e, "6 hours", F.sum("value")).select("series_id", F.unix_timestamp("ts").alias("t"), F.col("value").alias("c"))


@query(f"{_M} SELECT series_id, pos FROM t WHERE pos % 2 = 0 UNION ALL SELECT series_id, pos FROM t WHERE pos % 3 = 0")
def set_union_tiers(spark, d):
    m = _match(spark, d).select("series_id", "pos")
    return m.filter("pos % 2 = 0").union(m.filter("pos % 3 = 0"))


@query(f"{_M} SELECT series_id, pos FROM t WHERE pos % 2 = 0 INTERSECT SELECT series_id, pos FROM t WHERE pos % 3 = 0")
def set_intersect_sets(spark, d):
    m = _match(spark, d).select("series_id", "pos")
    return m.filter("pos % 2 = 0").intersect(m.filter("pos % 3 = 0"))


@query(f"{_M} SELECT series_id, pos FROM t EXCEPT SELECT series_id, pos FROM t WHERE pos % 3 = 0")
def set_except_recall(spark, d):
    m = _match(spark, d).select("series_id", "pos")
    return m.exceptAll(m.filter("pos % 3 = 0"))


@query("SELECT event_id, (floor(sqrt(value) * 1e6 + 0.5) / 1e6)::DOUBLE AS root, (floor(ln(value + 1) * 1e6 + 0.5) / 1e6)::DOUBLE AS logged, floor(value)::BIGINT AS fl, ceil(value)::BIGINT AS ce, sign(value - 50)::INT AS side, (floor(atan2(value, 10) * 1e6 + 0.5) / 1e6)::DOUBLE AS turn FROM events")
def fn_math(spark, d):
    six = lambda x: F.floor(x * 1e6 + 0.5) / F.lit(1e6)
    v = F.col("value")
    return table(spark, d, "events").select("event_id", six(F.sqrt(v)).alias("root"), six(F.ln(v + 1)).alias("logged"), F.floor(v).alias("fl"), F.ceil(v).alias("ce"), F.signum(v - 50).cast("int").alias("side"), six(F.atan2(v, F.lit(10.0))).alias("turn"))


@query("SELECT conv_id, turn, length(text) AS n, upper(role) AS role, left(text, 5) AS head, len(string_split(text, ' ')) AS words, regexp_extract(text, '[A-Za-z]+') AS first_word FROM conversations")
def fn_string_series(spark, d):
    return table(spark, d, "conversations").select(
        "conv_id", "turn", F.length("text").cast("bigint").alias("n"), F.upper("role").alias("role"), F.substring("text", 1, 5).alias("head"),
        F.size(F.split("text", " ")).cast("bigint").alias("words"), F.regexp_extract("text", "[A-Za-z]+", 0).alias("first_word"),
    )


@query("SELECT event_id, (props::JSON ->> 'k') AS k FROM events")
def fn_json_props(spark, d):
    return table(spark, d, "events").select("event_id", F.get_json_object("props", "$.k").alias("k"))


@query("SELECT o_orderkey, year(o_orderdate) AS y, month(o_orderdate) AS m, epoch(date_trunc('month', o_orderdate))::BIGINT AS m0, date_diff('day', DATE '1992-01-01', o_orderdate::DATE) AS days FROM orders")
def fn_date_grid(spark, d):
    t = F.col("o_orderdate").cast("timestamp")
    return table(spark, d, "orders").select("o_orderkey", F.year(t).cast("bigint").alias("y"), F.month(t).cast("bigint").alias("m"), F.unix_timestamp(F.date_trunc("month", t)).alias("m0"), F.datediff(t, F.lit("1992-01-01")).cast("bigint").alias("days"))


@query("SELECT event_id, CASE WHEN value > 50 THEN value::BIGINT END AS big, coalesce(nullif(user_id % 5, 0), -1) AS part, greatest(value, 50.0)::BIGINT AS floor50 FROM (SELECT event_id, floor(value) AS value, user_id FROM events)")
def fn_null_guard(spark, d):
    e = table(spark, d, "events").select("event_id", F.floor("value").alias("value"), "user_id")
    return e.select("event_id", F.when(F.col("value") > 50, F.col("value")).alias("big"), F.coalesce(F.nullif(F.col("user_id") % 5, F.lit(0)), F.lit(-1)).alias("part"), F.greatest("value", F.lit(50)).alias("floor50"))


@query("WITH h AS (SELECT quantile_disc(CAST(round(value * 100) AS BIGINT), 0.9) AS q FROM events) SELECT user_id, count(*) AS n FROM events, h WHERE CAST(round(value * 100) AS BIGINT) > q GROUP BY user_id")
def sub_eps_percentile(spark, d):
    table(spark, d, "events").select("user_id", series.cents("value").alias("c")).createOrReplaceTempView("sm_events")
    return spark.sql("SELECT user_id, count(*) AS n FROM sm_events WHERE c > (SELECT percentile_disc(0.9) WITHIN GROUP (ORDER BY c) FROM sm_events) GROUP BY user_id")


_EMB = "e AS (SELECT vec_id, embedding::DOUBLE[] AS v FROM embeddings), z AS (SELECT v AS u FROM e WHERE vec_id = 0)"


@query(f"""WITH {_EMB}, x AS (SELECT vec_id, unnest(u) AS u, unnest(v) AS v FROM e, z WHERE vec_id > 0)
SELECT vec_id, {sqltext.r('regr_slope(v, u)', 6, 'a')}, {sqltext.r('sqrt(regr_syy(v, u) - regr_sxy(v, u) ** 2 / regr_sxx(v, u))', 6, 'dist')}, {sqltext.r('sum(u * v)', 6, 'dot')} FROM x GROUP BY vec_id""")
def sql_functions(spark, d):
    sqlfuncs.register(spark)
    series.embed_whole(spark, d).createOrReplaceTempView("sm_embed")
    return spark.sql("""SELECT e.vec_id, floor(sm_fit(z.v, e.v).a * 1000000 + 0.5) / 1000000D + 0D AS a, floor(sm_min_error(z.v, e.v) * 1000000 + 0.5) / 1000000D + 0D AS dist,
      floor(sm_dot(z.v, e.v) * 1000000 + 0.5) / 1000000D + 0D AS dot FROM sm_embed e JOIN (SELECT v FROM sm_embed WHERE vec_id = 0) z WHERE e.vec_id > 0""")


@query(f"{_M} SELECT series_id, pos, c FROM t")
def sink_roundtrip(spark, d):
    return io.roundtrip(settle(_match(spark, d)), "parquet")


@query("SELECT l_suppkey AS series_id, count(*) AS n, max(CAST(round(l_extendedprice * 100) AS BIGINT)) AS most FROM lineitem GROUP BY l_suppkey")
def src_parquet_points(spark, d):
    points = io.read_points(spark, f"{d}/lineitem.parquet", schema="l_suppkey bigint, l_extendedprice double")
    return points.groupBy(F.col("l_suppkey").alias("series_id")).agg(F.count(F.lit(1)).alias("n"), F.max(series.cents("l_extendedprice")).alias("most"))


@query(f"WITH {sqltext._DAYS} SELECT series_id, epoch(day)::BIGINT AS t, c FROM d WHERE c > 9000000 AND day BETWEEN TIMESTAMP '1995-01-01' AND TIMESTAMP '1996-06-30' AND series_id % 7 IN (1, 2, 5) AND NOT isnan(c / 100.0::DOUBLE)")
def filter_matches_by_date(spark, d):
    days = series._supplier_days(spark, d)
    some = (F.col("c") > 9000000) & F.col("day").between(F.lit("1995-01-01").cast("timestamp_ntz"), F.lit("1996-06-30").cast("timestamp_ntz"))
    kept = days.filter(some & (F.col("series_id") % 7).isin(1, 2, 5) & ~F.isnan(F.col("c") / F.lit(100.0)))
    return kept.select("series_id", F.unix_timestamp(F.col("day").cast("timestamp")).alias("t"), "c")


@query(f"{_M} SELECT t.series_id, t.pos, sum(CAST(round(p.value * 100) AS BIGINT))::BIGINT AS total FROM t JOIN p ON p.series_id = t.series_id AND p.pos BETWEEN t.pos AND t.pos + 3 GROUP BY ALL HAVING count(*) = 4")
def join_candidates_values(spark, d):
    """Candidates with the chunks that hold their values."""
    p = series.supplier_high(spark, d)
    at = _match(spark, d).withColumn("chunk_id", F.expr("pos div 512").cast("bigint"))
    rows = at.join(chunk_points(p, 4).hint("merge"), ["series_id", "chunk_id"]).withColumn("v", F.slice("vals", (F.col("pos") - F.col("start_pos") + 1).cast("int"), F.lit(4)))
    total = F.aggregate(F.transform("v", lambda x: F.round(x * 100).cast("bigint")), F.lit(0).cast("bigint"), lambda s, x: s + x)
    return rows.filter(F.size("v") == 4).select("series_id", "pos", total.alias("total"))


@query(f"""WITH {sqltext.EVENT_USER}, {sqltext.windows(16)}, {sqltext.planted(16, (0, 1, 2))}, ql AS (SELECT query_id, list(u ORDER BY j) AS q FROM qs GROUP BY query_id),
x AS (SELECT query_id, list_max(list_transform(range(1, 17), lambda i: abs(q[i] - v[i]))) AS far FROM w, ql) SELECT query_id::BIGINT AS query_id, count(*) AS n, {sqltext.r('min(far)', 3, 'least')} FROM x GROUP BY query_id""")
def cross_windows_queries(spark, d):
    """Every window with every query of a set of three."""
    from . import geometry, workloads

    p = series.event_user(spark, d)
    rows = extract_windows(p, 16).crossJoin(F.broadcast(workloads.planted(p, 16, (0, 1, 2))))
    far = rows.select("query_id", geometry.lp_distance("q", "v", float("inf")).alias("far")).groupBy(F.col("query_id").cast("bigint").alias("query_id"))
    return far.agg(F.count(F.lit(1)).alias("n"), (F.floor(F.min("far") * 1000 + 0.5) / F.lit(1000.0)).alias("least"))


@query("WITH e AS (SELECT event_id, user_id, epoch_us(ts) // 1000000 AS t, CAST(round(value * 100) AS BIGINT) AS c FROM events) SELECT event_id, sum(c) OVER (PARTITION BY user_id ORDER BY t RANGE BETWEEN 86400 PRECEDING AND CURRENT ROW)::BIGINT AS day, count(*) OVER (PARTITION BY user_id ORDER BY t RANGE BETWEEN 86400 PRECEDING AND 3600 FOLLOWING) AS near FROM e")
def win_range_frame(spark, d):
    e = table(spark, d, "events").select("event_id", "user_id", F.unix_timestamp(F.col("ts").cast("timestamp")).alias("t"), series.cents("value").alias("c"))
    w = W.partitionBy("user_id").orderBy("t")
    return e.select("event_id", F.sum("c").over(w.rangeBetween(-86400, 0)).alias("day"), F.count(F.lit(1)).over(w.rangeBetween(-86400, 3600)).alias("near"))


_SIX = lambda x: (F.floor(x * 1e6 + 0.5) / F.lit(1e6) + F.lit(0.0))


@query(f"""WITH e AS (SELECT vec_id, embedding::DOUBLE[] AS v FROM embeddings)
SELECT vec_id, {sqltext.r('list_max(v)', 6, 'most')}, {sqltext.r('list_min(v)', 6, 'least')}, len(list_filter(v, lambda x: x > 0)) AS above, list_position(v, list_max(v))::BIGINT AS at, {sqltext.r('list_sum(v[1:4])', 6, 'head')},
  {sqltext.r('list_reverse(v)[1]', 6, 'last')}, len(list_distinct(list_transform(v, lambda x: x > 0))) AS signs, len(list_concat(v, v[1:2])) AS longer, list_sum(list_transform(range(1, 65), lambda i: CASE WHEN v[i] > 0 THEN i ELSE 0 END))::BIGINT AS places FROM e""")
def fn_array(spark, d):
    e = series.embed_whole(spark, d)
    positive = F.transform("v", lambda x: x > 0)
    return e.select(
        "vec_id", _SIX(F.array_max("v")).alias("most"), _SIX(F.array_min("v")).alias("least"), F.size(F.filter("v", lambda x: x > 0)).cast("bigint").alias("above"),
        F.array_position("v", F.array_max("v")).cast("bigint").alias("at"), _SIX(F.aggregate(F.slice("v", 1, 4), F.lit(0.0), lambda s, x: s + x)).alias("head"), _SIX(F.element_at(F.reverse("v"), 1)).alias("last"),
        F.size(F.array_distinct(positive)).cast("bigint").alias("signs"), F.size(F.concat("v", F.slice("v", 1, 2))).cast("bigint").alias("longer"),
        F.aggregate(F.transform("v", lambda x, i: F.when(x > 0, i + 1).otherwise(0)), F.lit(0).cast("bigint"), lambda s, x: s + x).alias("places"),
    )


@query("""WITH n AS (SELECT user_id, event_type, count(*) AS n FROM events GROUP BY ALL)
SELECT user_id, count(*) AS kinds, coalesce(string_agg(event_type || ':' || n, ',' ORDER BY event_type) FILTER (n >= 3), '') AS often FROM n GROUP BY user_id""")
def fn_map(spark, d):
    n = table(spark, d, "events").groupBy("user_id", "event_type").agg(F.count(F.lit(1)).alias("n")).groupBy("user_id")
    maps = n.agg(F.map_from_entries(F.array_sort(F.collect_list(F.struct("event_type", "n")))).alias("m"))
    often = F.map_entries(F.map_filter("m", lambda k, v: v >= 3))
    return maps.select("user_id", F.size(F.map_keys("m")).cast("bigint").alias("kinds"), F.array_join(F.transform(often, lambda e: F.concat_ws(":", e["key"], e["value"].cast("string"))), ",").alias("often"))


@query("SELECT c_custkey FROM customer c WHERE EXISTS (SELECT 1 FROM orders o WHERE o.o_custkey = c.c_custkey AND o.o_totalprice > 50 * c.c_acctbal AND o.o_totalprice > 200000)")
def sub_exists(spark, d):
    table(spark, d, "customer").createOrReplaceTempView("sm_customer")
    table(spark, d, "orders").createOrReplaceTempView("sm_orders")
    return spark.sql("SELECT c_custkey FROM sm_customer c WHERE EXISTS (SELECT 1 FROM sm_orders o WHERE o.o_custkey = c.c_custkey AND o.o_totalprice > 50 * c.c_acctbal AND o.o_totalprice > 200000)")


@query("""WITH h AS (SELECT user_id, unnest(generate_series(date_trunc('hour', min(ts)), date_trunc('hour', min(ts)) + INTERVAL 48 HOUR, INTERVAL 1 HOUR)) AS t FROM events GROUP BY user_id)
SELECT h.user_id, epoch(h.t)::BIGINT AS t, e.event_id FROM h ASOF LEFT JOIN events e ON h.user_id = e.user_id AND e.ts <= h.t""")
def asof_hourly(spark, d):
    """The last event of each user at the hours of its first two days."""
    e = table(spark, d, "events").select("user_id", F.col("ts").cast("timestamp").alias("ts"), "event_id")
    grid = e.groupBy("user_id").agg(F.date_trunc("hour", F.min("ts")).alias("lo"))
    grid = grid.select("user_id", F.explode(F.expr("sequence(lo, lo + interval 48 hours, interval 1 hour)")).alias("ts"))
    return regular.asof(grid, e, "user_id", "ts", ["event_id"]).select("user_id", F.unix_timestamp("ts").alias("t"), "event_id")


@query(f"{_M} SELECT series_id % 4 AS part, pos % 3 AS third, count(*) AS n, sum(c)::BIGINT AS cost FROM t GROUP BY CUBE (series_id % 4, pos % 3)")
def cube_cost(spark, d):
    m = _match(spark, d).select((F.col("series_id") % 4).alias("part"), (F.col("pos") % 3).alias("third"), "c")
    return m.cube("part", "third").agg(F.count(F.lit(1)).alias("n"), F.sum("c").alias("cost"))


@query(f"{_M} SELECT series_id, coalesce(sum(c) FILTER (pos % 3 = 0), 0)::BIGINT AS c0, coalesce(sum(c) FILTER (pos % 3 = 1), 0)::BIGINT AS c1, coalesce(sum(c) FILTER (pos % 3 = 2), 0)::BIGINT AS c2 FROM t GROUP BY series_id")
def pivot_costs(spark, d):
    out = _match(spark, d).withColumn("third", F.col("pos") % 3).groupBy("series_id").pivot("third", [0, 1, 2]).agg(F.sum("c"))
    return out.select("series_id", *[F.coalesce(F.col(str(i)), F.lit(0)).alias(f"c{i}") for i in range(3)])


@query(f"{_M} SELECT series_id, pos, rank() OVER w AS rk, ntile(5) OVER w AS nt, {sqltext.r('percent_rank() OVER w', 6, 'pr')}, {sqltext.r('cume_dist() OVER w', 6, 'cd')} FROM t WINDOW w AS (PARTITION BY series_id ORDER BY c DESC, pos)")
def win_rank_matches(spark, d):
    w = W.partitionBy("series_id").orderBy(F.desc("c"), "pos")
    return _match(spark, d).select("series_id", "pos", F.rank().over(w).cast("bigint").alias("rk"), F.ntile(5).over(w).cast("bigint").alias("nt"), _SIX(F.percent_rank().over(w)).alias("pr"), _SIX(F.cume_dist().over(w)).alias("cd"))


@query(f"""WITH {sqltext.SUPPLIER_HIGH}, v AS (SELECT series_id, pos, CAST(round(value * 100) AS BIGINT) AS c FROM p)
SELECT series_id, pos, c - lag(c) OVER w AS back, lead(c, 2) OVER w - c AS ahead, nth_value(c, 3) OVER (w ROWS BETWEEN UNBOUNDED PRECEDING AND UNBOUNDED FOLLOWING) AS third, last_value(c) OVER (w ROWS BETWEEN UNBOUNDED PRECEDING AND UNBOUNDED FOLLOWING) AS last FROM v WINDOW w AS (PARTITION BY series_id ORDER BY pos)""")
def win_lag_returns(spark, d):
    v = series.supplier_high(spark, d).select("series_id", F.col("pos").cast("bigint").alias("pos"), F.round(F.col("value") * 100).cast("bigint").alias("c"))
    w = W.partitionBy("series_id").orderBy("pos")
    whole = w.rowsBetween(W.unboundedPreceding, W.unboundedFollowing)
    return v.select("series_id", "pos", (F.col("c") - F.lag("c").over(w)).alias("back"), (F.lead("c", 2).over(w) - F.col("c")).alias("ahead"), F.nth_value("c", 3).over(whole).alias("third"), F.last("c").over(whole).alias("last"))


@query(f"{_M} SELECT c // 100000 AS bucket, count(DISTINCT series_id) AS series, count(*) AS n FROM t GROUP BY 1")
def agg_distinct_series(spark, d):
    return _match(spark, d).groupBy(F.expr("c div 100000").alias("bucket")).agg(F.count_distinct("series_id").alias("series"), F.count(F.lit(1)).alias("n"))


@query(f"{_M} SELECT series_id, arg_max(pos, (c, -pos)) AS best, max(c) AS c, arg_min(pos, (c, pos)) AS worst FROM t GROUP BY series_id")
def agg_best_match(spark, d):
    m = _match(spark, d)
    return m.groupBy("series_id").agg(F.max_by("pos", F.struct("c", -F.col("pos"))).alias("best"), F.max("c").alias("c"), F.min_by("pos", F.struct("c", "pos")).alias("worst"))


@query(f"WITH {sqltext.EVENT_USER}, {sqltext.windows(16)} SELECT series_id, pos, {sqltext.r('list_sum(v)', 4, 'total')}, {sqltext.r('v[1]', 4, 'first')}, {sqltext.r('v[16]', 4, 'last')} FROM w")
def udtf_windows(spark, d):
    tablefuncs.register(spark)
    series.event_user(spark, d).select("series_id", "pos", "value").createOrReplaceTempView("sm_points")
    four = lambda x: F.floor(x * 1e4 + 0.5) / F.lit(1e4) + F.lit(0.0)
    w = spark.sql("SELECT series_id, pos, v FROM sm_windows(16, TABLE(sm_points) PARTITION BY series_id ORDER BY pos)")
    return w.select("series_id", "pos", four(F.aggregate("v", F.lit(0.0), lambda s, x: s + x)).alias("total"), four(F.col("v")[0]).alias("first"), four(F.col("v")[15]).alias("last"))


@query(f"""WITH {sqltext.EVENT_USER}, {sqltext.planted(16, (0, 1, 2))}, {sqltext.matches(16, 80.0)} SELECT query_id::BIGINT AS query_id, series_id::BIGINT AS series_id, pos::BIGINT AS pos, {sqltext.r('a', 4)}, {sqltext.r('dist', 3)} FROM mt""")
def udtf_match(spark, d):
    """The search as a lateral table function, for a handful of queries."""
    from . import workloads

    tablefuncs.register(spark)
    p = series.event_user(spark, d)
    held = workloads.planted(p, 16, (0, 1, 2)).agg(F.transform(F.array_sort(F.collect_list(F.struct("query_id", "q"))), lambda x: x["q"]).alias("qs"))
    extract_windows(p, 16).join(F.broadcast(held), F.lit(True)).createOrReplaceTempView("sm_asked")  # one row
    out = spark.sql("SELECT m.query_id, w.series_id, w.pos, m.a, m.dist FROM sm_asked w, LATERAL sm_match(w.v, w.qs, 80.0D) m")
    return out.select(*[F.col(c).cast("bigint").alias(c) for c in ("query_id", "series_id", "pos")], (F.floor(F.col("a") * 1e4 + 0.5) / F.lit(1e4) + F.lit(0.0)).alias("a"), (F.floor(F.col("dist") * 1e3 + 0.5) / F.lit(1e3) + F.lit(0.0)).alias("dist"))


@query("SELECT user_id, CAST(round(min(value) * 100) AS BIGINT) AS low, CAST(round(max(value) * 100) AS BIGINT) AS high FROM events GROUP BY user_id")
def box_agg_events(spark, d):
    box = table(spark, d, "events").groupBy("user_id").agg(tablefuncs.box_agg("value").alias("box"))
    return box.select("user_id", F.round(F.col("box")[0] * 100).cast("bigint").alias("low"), F.round(F.col("box")[1] * 100).cast("bigint").alias("high"))
