"""Queries of the methods, variants, baselines, measures and workloads, each with its SQL where SQL can say it."""

from __future__ import annotations

from pyspark.sql import Column, DataFrame, SparkSession
from pyspark.sql import functions as F

from . import baselines as B
from . import geometry as G
from . import measures as M
from . import penetrate as P
from . import search as S
from . import series, sqltext
from . import workloads as WL
from .blocks import COSTS, METHODS, costs, search_cpu
from .features import features_expr, prepare, rows_of, window_features
from .index_dynamic import build_dynamic
from .index_pack import build_packed, check_invariants
from .plans import lean, settle, stored
from .windows import extract_windows, with_center

N_WALK, N_EVENT = 32, 16
WALK_IDS = [*range(10), *range(50, 60)]
EVENT_IDS = list(range(10))
ALL_IDS = list(range(100))  # the queries of the experiments
_Q: dict = {}
_SQL: dict = {}


def query(sql: str | None = None):
    def keep(f):
        _Q[f.__name__] = f
        if sql is not None:
            _SQL[f.__name__] = sql
        return f

    return keep


def r(x, k: int = 3) -> Column:
    """Rounds as the SQL does; an exact rule, as engines differ in their own rounding."""
    x = F.col(x) if isinstance(x, str) else x
    return F.floor(x * 10**k + 0.5) / F.lit(float(10**k)) + F.lit(0.0)


def _rounded(df: DataFrame, **places) -> DataFrame:
    return df.withColumns({c: r(c, k) for c, k in places.items()})


def matches_out(df: DataFrame, k: int = 1) -> DataFrame:
    return df.select(F.col("query_id").cast("bigint").alias("query_id"), F.col("series_id").cast("bigint").alias("series_id"), F.col("pos").cast("bigint").alias("pos"), r("a", 4).alias("a"), r("b", k).alias("b"), r("dist", k).alias("dist"))


def _matches_sql(points: str, n: int, ids, eps, k: int = 1, amp: float = WL.AMP, where: str = "true") -> str:
    out = f"SELECT query_id::BIGINT AS query_id, series_id::BIGINT AS series_id, pos::BIGINT AS pos, {sqltext.r('a', 4)}, {sqltext.r('b', k)}, {sqltext.r('dist', k)} FROM mt WHERE {where}"
    return f"WITH {points}, {sqltext.planted(n, ids, amp)}, {sqltext.matches(n, eps)} {out}"


def _walk(spark, d):
    return settle(series.supplier_walk(spark, d))


def _events(spark, d):
    return series.event_user(spark, d)


def _walk_queries(points, eps, ids=WALK_IDS):
    return settle(WL.planted(points, N_WALK, ids)).withColumn("eps", F.lit(float(eps)))


def _sweep(points):
    """(query_id, q, eps): the planted queries under every bound of the sweep; query_id also tells the bound."""
    bounds = points.sparkSession.createDataFrame(list(enumerate(WL.LADDER)), "nth int, eps double")
    rows = settle(WL.planted(points, N_WALK, ALL_IDS)).join(F.broadcast(bounds), F.lit(True))  # a row per bound
    return settle(rows.select((F.col("query_id") + F.col("nth") * len(ALL_IDS)).cast("int").alias("query_id"), "q", "eps"))


def _bound():
    return F.element_at(F.array(*map(F.lit, WL.LADDER)), (F.expr(f"query_id div {len(ALL_IDS)}") + 1).cast("int"))


def _event_queries(points, eps):
    return settle(WL.planted(points, N_EVENT, EVENT_IDS)).withColumn("eps", F.lit(float(eps)))


# Short sequences ----------------------------------------------------------------------------------------------------


@query("""WITH s AS (SELECT l_returnflag AS name, l_linenumber AS pos, sum(round(l_extendedprice * 100)::BIGINT)::DOUBLE / count(*) AS v FROM lineitem GROUP BY ALL),
x AS (SELECT u.name AS query, w.name AS stored, u.v AS u, w.v AS v FROM s u JOIN s w ON u.pos = w.pos AND u.name < w.name)
SELECT query, stored, (floor(regr_slope(v, u) * 1000 + 0.5) / 1000)::DOUBLE AS a, (floor(regr_intercept(v, u) * 1000 + 0.5) / 1000 + 0.0)::DOUBLE AS b,
  (floor(sqrt(greatest(0, regr_syy(v, u) - regr_sxy(v, u) ** 2 / regr_sxx(v, u))) * 1000 + 0.5) / 1000)::DOUBLE AS dist FROM x GROUP BY ALL""")
def fig1_example(spark: SparkSession, d: str) -> DataFrame:
    """A few short sequences, each fitted to the others: mean price in cents by line number, one sequence per return flag."""
    s = settle(series.flag_lines(spark, d))
    other = s.select("pos", F.col("name").alias("stored"), F.col("value").alias("v"))
    rows = s.select("pos", F.col("name").alias("query"), F.col("value").alias("u")).join(other, "pos").filter("query < stored")
    both = rows.groupBy("query", "stored").agg(F.array_sort(F.collect_list(F.struct("pos", "u", "v"))).alias("x"))
    pairs = both.select("query", "stored", F.transform("x", lambda e: e["u"]).alias("u"), F.transform("x", lambda e: e["v"]).alias("v"))
    f = G.fit("u", "v")
    return pairs.select("query", "stored", r(f["a"]).alias("a"), r(f["b"]).alias("b"), r(f["dist"]).alias("dist"))


# Vector primitives on embeddings --------------------------------------------------------------------------------------

_EMB = "e AS (SELECT vec_id, embedding::DOUBLE[] AS v FROM embeddings), z AS (SELECT v AS u FROM e WHERE vec_id = 0)"


def _emb_pairs(spark, d):
    e = series.embed_whole(spark, d)
    return e.select("vec_id", "v").join(F.broadcast(e.filter("vec_id = 0").select(F.col("v").alias("u"))), F.lit(True))  # one row


@query(f"""WITH {_EMB}, x AS (SELECT vec_id, list_transform(range(1, 65), lambda i: abs(u[i] - v[i])) AS g FROM e, z)
SELECT vec_id, {sqltext.r('list_sum(g)', 6, 'l1')}, {sqltext.r('sqrt(list_sum(list_transform(g, lambda t: t * t)))', 6, 'l2')}, {sqltext.r('list_max(g)', 6, 'linf')},
 {sqltext.r('list_sum(list_transform(g, lambda t: t ** 3)) ** (1.0/3)', 6, 'l3')} FROM x""")
def lp_distances(spark, d):
    p = _emb_pairs(spark, d)
    return p.select("vec_id", r(G.lp_distance("u", "v", 1), 6).alias("l1"), r(G.lp_distance("u", "v", 2), 6).alias("l2"), r(G.lp_distance("u", "v", float("inf")), 6).alias("linf"), r(G.lp_distance("u", "v", 3), 6).alias("l3"))


@query(f"""WITH {_EMB}, x AS (SELECT vec_id, u, v, list_dot_product(u, v) AS dot, list_dot_product(v, v) AS vv FROM e, z)
SELECT vec_id, {sqltext.r('dot', 6)}, {sqltext.r('sqrt(vv)', 6, 'norm')}, {sqltext.r('acos(greatest(-1, least(1, dot / sqrt(vv) / sqrt(list_dot_product(u, u)))))', 4, 'angle')},
 {sqltext.r('dot / vv * v[1]', 6, 'along1')}, {sqltext.r('u[1] - dot / vv * v[1]', 6, 'perp1')}, {sqltext.r('sqrt(greatest(0, list_dot_product(u, u) - dot * dot / vv))', 4, 'gap')} FROM x WHERE vec_id > 0""")
def vector_ops(spark, d):
    p = _emb_pairs(spark, d).filter("vec_id > 0")
    zero = F.array_repeat(F.lit(0.0), 64)
    return p.select(
        "vec_id", r(G.dot("u", "v"), 6).alias("dot"), r(G.norm("v"), 6).alias("norm"), r(G.angle("u", "v"), 4).alias("angle"),
        r(G.proj_along("u", "v")[0], 6).alias("along1"), r(G.proj_perp("u", "v")[0], 6).alias("perp1"), r(G.point_gap("u", zero, "v"), 4).alias("gap"),
    )


_FIT = """x AS (SELECT vec_id, unnest(u) AS u, unnest(v) AS v FROM e, z WHERE vec_id > 0),
f AS (SELECT vec_id, regr_slope(v, u) AS a, regr_intercept(v, u) AS b, sqrt(regr_syy(v, u) - regr_sxy(v, u) ** 2 / regr_sxx(v, u)) AS dist, sqrt(regr_syy(v, u)) AS ss FROM x GROUP BY vec_id)"""


@query(f"WITH {_EMB}, {_FIT} SELECT vec_id, {sqltext.r('a', 6)}, {sqltext.r('b', 6)}, {sqltext.r('dist', 6)}, {sqltext.r('dist / ss', 6, 'rel')}, dist <= 0.95 AS similar FROM f")
def fit_pairs_embed(spark, d):
    f = G.fit("u", "v")
    p = _emb_pairs(spark, d).filter("vec_id > 0")
    return p.select("vec_id", r(f["a"], 6).alias("a"), r(f["b"], 6).alias("b"), r(f["dist"], 6).alias("dist"), r(G.rel_error("u", "v"), 6).alias("rel"), G.is_similar("u", "v", 0.95).alias("similar"))


@query(f"WITH {_EMB}, {_FIT} SELECT vec_id, 64::BIGINT AS n, {sqltext.r('a', 6)}, {sqltext.r('b', 6)}, {sqltext.r('dist', 6)} FROM f")
def fit_by_regression(spark, d):
    p = _emb_pairs(spark, d).filter("vec_id > 0").select("vec_id", F.explode(F.arrays_zip("u", "v")).alias("x")).select("vec_id", "x.u", "x.v")
    return _rounded(G.fit_by_agg(p, ["vec_id"], "u", "v"), a=6, b=6, dist=6)


@query(f"""WITH {_EMB}, x AS (SELECT vec_id, unnest(u) AS u, unnest(v) AS v FROM e, z), m AS (SELECT *, avg(u) OVER w AS mu, avg(v) OVER w AS mv FROM x WINDOW w AS (PARTITION BY vec_id))
SELECT vec_id, {sqltext.r('sqrt(sum(((u - mu) * 0.5 - (v - mv)) ** 2))', 6, 'dist')} FROM m GROUP BY vec_id""")
def error_at_scale(spark, d):
    return _emb_pairs(spark, d).select("vec_id", r(G.error_at_scale("u", "v", F.lit(0.5)), 6).alias("dist"))


@query(f"WITH {_EMB}, x AS (SELECT vec_id, unnest(u) AS u, unnest(v) AS v FROM e, z) SELECT vec_id, {sqltext.r('sqrt(sum((u * 0.5 + 0.01 - v) ** 2))', 6, 'dist')} FROM x GROUP BY vec_id")
def error_at_pair(spark, d):
    return _emb_pairs(spark, d).select("vec_id", r(G.error_at("u", "v", F.lit(0.5), F.lit(0.01)), 6).alias("dist"))


@query(f"""WITH {_EMB}, x AS (SELECT vec_id, generate_subscripts(v, 1) AS i, unnest(u) AS u, unnest(v) AS v FROM e, z)
SELECT vec_id, {sqltext.r('sum(u * 2 + 3 + v)', 6, 'moved')}, {sqltext.r('sqrt(sum((u + 0.25 * v) ** 2))', 6, 'on_line')}, true AS on_plane FROM x GROUP BY vec_id""")
def scale_shift_line(spark, d):
    p = _emb_pairs(spark, d)
    return p.select(
        "vec_id", r(G.total(G.plus(G.scale_shift("u", F.lit(2.0), F.lit(3.0)), "v")), 6).alias("moved"), r(G.norm(G.line_at("u", "v", F.lit(0.25))), 6).alias("on_line"),
        G.on_plane(G.center("v"), F.array_repeat(F.lit(0.0), 64), G.ones(64)).alias("on_plane"),
    )


# Windows --------------------------------------------------------------------------------------------------------------

_EW = f"WITH {sqltext.EVENT_USER}, {sqltext.windows(N_EVENT)}"
_WSUM = f"SELECT series_id, pos, {sqltext.r('list_sum(v)', 4, 'total')}, {sqltext.r('v[1]', 4, 'first')}, {sqltext.r('v[16]', 4, 'last')} FROM w"


def _window_digest(w):
    return w.select("series_id", F.col("pos").cast("bigint").alias("pos"), r(G.total("v"), 4).alias("total"), r(F.col("v")[0], 4).alias("first"), r(F.col("v")[N_EVENT - 1], 4).alias("last"))


@query(f"{_EW} {_WSUM}")
def windows_events_n16(spark, d):
    return _window_digest(extract_windows(_events(spark, d), N_EVENT))


@query(f"{_EW} {_WSUM}")
def windows_conv_form(spark, d):
    return _window_digest(extract_windows(_events(spark, d), N_EVENT, strategy="conv"))


@query(f"{_EW} {_WSUM}")
def windows_chunk_form(spark, d):
    return _window_digest(extract_windows(_events(spark, d), N_EVENT, strategy="chunk"))


@query(f"{_EW} {_WSUM} WHERE pos % 4 = 0")
def windows_stride(spark, d):
    return _window_digest(extract_windows(_events(spark, d), N_EVENT, stride=4))


@query(f"{_EW} SELECT series_id, pos, {sqltext.r('list_avg(v)', 4, 'mu')}, {sqltext.r('sqrt(list_sum(list_transform(v, lambda x: (x - list_avg(v)) ** 2)))', 4, 'ss')} FROM w")
def center_stats(spark, d):
    w = with_center(extract_windows(_events(spark, d), N_EVENT))
    return w.select("series_id", F.col("pos").cast("bigint").alias("pos"), r("mu", 4).alias("mu"), r("ss", 4).alias("ss"))


@query(f"WITH {sqltext.EVENT_USER} SELECT series_id, pos, {sqltext.r('value - avg(value) OVER (PARTITION BY series_id)', 4, 'value')} FROM p")
def center_events(spark, d):
    whole = _events(spark, d).groupBy("series_id").agg(F.array_sort(F.collect_list(F.struct("pos", "value"))).alias("x"))
    out = whole.select("series_id", F.posexplode(G.center(F.transform("x", lambda e: e["value"]))).alias("pos", "value"))
    return out.select("series_id", F.col("pos").cast("bigint").alias("pos"), r("value", 4).alias("value"))


_FIRST = "q0 AS (SELECT v AS u FROM w ORDER BY series_id, pos LIMIT 1), x AS (SELECT series_id, pos, unnest(u) AS u, unnest(v) AS v FROM w, q0)"
_GAPS = f"{_EW}, {_FIRST} SELECT series_id, pos, {sqltext.r('sqrt(greatest(0, regr_syy(v, u) - regr_sxy(v, u) ** 2 / regr_sxx(v, u)))', 3, 'dist')} FROM x GROUP BY series_id, pos"


def _first_pairs(spark, d):
    w = extract_windows(_events(spark, d), N_EVENT)
    first = w.orderBy("series_id", "pos").limit(1).select(F.col("v").alias("u"))
    return w.join(F.broadcast(first), F.lit(True))  # one row


@query(_GAPS)
def line_gap_events(spark, d):
    return _first_pairs(spark, d).select("series_id", F.col("pos").cast("bigint").alias("pos"), r(G.min_error_lines("u", "v", N_EVENT)).alias("dist"))


@query(_GAPS)
def min_error_events(spark, d):
    return _first_pairs(spark, d).select("series_id", F.col("pos").cast("bigint").alias("pos"), r(G.min_error("u", "v")).alias("dist"))


# Scans, tree searches ---------------------------------------------------------------------------------------------------

_SCAN_EV = _matches_sql(sqltext.EVENT_USER, N_EVENT, EVENT_IDS, 80.0, 3)


def _scan_events(formula):
    def f(spark, d):
        p = _events(spark, d)
        return matches_out(B.scan_search(p, _event_queries(p, 80.0), N_EVENT, formula), 3)

    return f


for _name in ("lines", "centered", "regr", "arrow"):
    _Q[f"scan_{_name}_events"], _SQL[f"scan_{_name}_events"] = _scan_events(_name), _SCAN_EV


def _walk_sql(eps, where="true", ids=WALK_IDS):
    return _matches_sql(sqltext.SUPPLIER_WALK, N_WALK, ids, eps, where=where)


def _all_walk_queries(points, eps):
    return _walk_queries(points, eps, ALL_IDS)


@query(_walk_sql(95e3, ids=ALL_IDS))
def scan_walk_supplier(spark, d):
    p = _walk(spark, d)
    return matches_out(B.scan_search(p, _all_walk_queries(p, 95e3), N_WALK, "arrow"))


def _tree(eps, method, points=series.supplier_walk, n=N_WALK, queries=_walk_queries, **more):
    def f(spark, d):
        p = settle(points(spark, d))
        return matches_out(S.range_search(build_packed(p, n), queries(p, eps), method=method, **more))

    return f


for _name in ("gap", "balls"):
    _Q[f"range_{_name}_supplier"], _SQL[f"range_{_name}_supplier"] = _tree(95e3, _name), _walk_sql(95e3)


@query(_walk_sql(95e3))
def range_joins_supplier(spark, d):
    """The one tree, level by level."""
    p = _walk(spark, d)
    index = build_packed(p, N_WALK)
    return matches_out(S.joined_search(index, settle(prepare(_walk_queries(p, 95e3), N_WALK))))


@query(_walk_sql(95e3))
def range_tiles_supplier(spark, d):
    """The same with leaves cut by one feature after another."""
    p = _walk(spark, d)
    index = build_packed(p, N_WALK, order="tile")
    return matches_out(S.joined_search(index, settle(prepare(_walk_queries(p, 95e3), N_WALK))))


for _name in ("slab", "spheres"):
    _Q[f"range_{_name}_supplier"], _SQL[f"range_{_name}_supplier"] = _tree(95e3, _name, queries=_all_walk_queries), _walk_sql(95e3, ids=ALL_IDS)
_Q["exact_search_supplier"], _SQL["exact_search_supplier"] = _tree(0.0, "slab", queries=_all_walk_queries), _walk_sql(0.0, ids=ALL_IDS)
_Q["range_slab_noise"] = _tree(60e3, "slab", series.supplier_high)
_SQL["range_slab_noise"] = _matches_sql(sqltext.SUPPLIER_HIGH, N_WALK, WALK_IDS, 60e3)
_LIMITS = S.CostBound(a_min=0.4, a_max=2.5, b_min=-200e3, b_max=200e3)
_LIMIT_SQL = "a BETWEEN 0.4 AND 2.5 AND b BETWEEN -200000 AND 200000"
_Q["cost_bounds_supplier"], _SQL["cost_bounds_supplier"] = _tree(105e3, "slab", bounds=_LIMITS), _walk_sql(105e3, _LIMIT_SQL)
_Q["cost_pushdown_supplier"], _SQL["cost_pushdown_supplier"] = _tree(105e3, "slab", bounds=_LIMITS, pushdown=True), _walk_sql(105e3, _LIMIT_SQL)
_Q["cost_strict_events"] = _tree(80.0, "slab", series.event_user, N_EVENT, _event_queries, bounds=S.CostBound(max_abs_a=0.3))
_SQL["cost_strict_events"] = _matches_sql(sqltext.EVENT_USER, N_EVENT, EVENT_IDS, 80.0, 1, where="abs(a) < 0.3")


@query(f"""{_EW}, {_FIRST}, m AS (SELECT *, avg(u) OVER k AS mu, avg(v) OVER k AS mv FROM x WINDOW k AS (PARTITION BY series_id, pos)),
f AS (SELECT series_id, pos, greatest(0.2, least(0.5, regr_slope(v, u))) AS a, any_value(mu) AS mu, any_value(mv) AS mv FROM m GROUP BY series_id, pos)
SELECT series_id, pos, {sqltext.r('any_value(a)', 4, 'a')}, {sqltext.r('any_value(f.mv) - any_value(a) * any_value(f.mu)', 7, 'b')}, {sqltext.r('sqrt(sum((a * (u - m.mu) - (v - m.mv)) ** 2))', 3, 'dist')}
FROM m JOIN f USING (series_id, pos) GROUP BY series_id, pos""")
def cost_constrained(spark, d):
    f = S.fit_constrained(_first_pairs(spark, d).withColumnRenamed("u", "q"), 0.2, 0.5)
    # Offsets of limited scales are whole multiples of 1 / 3,200: at three digits many would be ties.
    return f.select("series_id", F.col("pos").cast("bigint").alias("pos"), r("a", 4).alias("a"), r("b", 7).alias("b"), r("dist").alias("dist"))


@query(_walk_sql(95e3))
def dynamic_rstar_supplier(spark, d):
    p = _walk(spark, d)
    return matches_out(S.range_search(build_dynamic(p, N_WALK, split="rstar"), _walk_queries(p, 95e3)))


@query(_matches_sql(sqltext.EVENT_USER, N_EVENT, EVENT_IDS, 80.0, 1))
def dynamic_quadratic_events(spark, d):
    p = settle(_events(spark, d))
    return matches_out(S.range_search(build_dynamic(p, N_EVENT, split="quadratic", reinsert=0), _event_queries(p, 80.0)))


@query(_matches_sql(sqltext.EVENT_USER, N_EVENT, EVENT_IDS, 80.0, 1))
def dynamic_linear_events(spark, d):
    p = settle(_events(spark, d))
    return matches_out(S.range_search(build_dynamic(p, N_EVENT, split="linear", reinsert=0), _event_queries(p, 80.0)))


@query(_matches_sql(sqltext.EVENT_USER, N_EVENT, EVENT_IDS, 80.0, 1))
def reduce_paa_events(spark, d):
    p = settle(_events(spark, d))
    return matches_out(S.range_search(build_packed(p, N_EVENT, 3, "paa"), _event_queries(p, 80.0)))


@query(_matches_sql(sqltext.EVENT_USER, N_EVENT, EVENT_IDS, 80.0, 1))
def reduce_none_events(spark, d):
    p = settle(_events(spark, d))
    return matches_out(S.range_search(build_packed(p, N_EVENT, 3, "none"), _event_queries(p, 80.0)))


@query(f"""WITH {sqltext.EVENT_USER}, {sqltext.planted(N_EVENT, EVENT_IDS)}, {sqltext.matches(N_EVENT, 80.0)}
SELECT query_id::BIGINT AS query_id, series_id::BIGINT AS series_id, pos::BIGINT AS pos, {sqltext.r('a', 4)}, {sqltext.r('b', 1)}, {sqltext.r('dist', 1)} FROM mt""")
def append_equals_rebuild(spark, d):
    p = settle(_events(spark, d))
    size = p.groupBy("series_id").agg(F.count(F.lit(1)).alias("len"))
    marked = settle(p.join(size, "series_id"))
    old, new = marked.filter("pos * 5 < len * 4").drop("len"), marked.filter("pos * 5 >= len * 4").drop("len")
    tiers = S.append(build_packed(settle(old), N_EVENT), settle(new))
    return matches_out(S.search_tiers(tiers, _event_queries(p, 80.0), 80.0).dropDuplicates(["query_id", "series_id", "pos"]))


@query(_matches_sql(sqltext.EVENT_USER, N_EVENT, EVENT_IDS, 80.0, 1))
def append_five_batches(spark, d):
    """The series grow in five batches; each is appended, searched with the index before it is compacted."""
    p = settle(_events(spark, d))
    size = p.groupBy("series_id").agg(F.count(F.lit(1)).alias("len"))
    marked = settle(p.join(size, "series_id").withColumn("batch", F.expr("pos * 5 div len")).drop("len"))
    part = [settle(marked.filter(F.col("batch") == i).drop("batch")) for i in range(5)]
    index = build_packed(part[0], N_EVENT)
    for new in part[1:]:
        tiers = S.append(index, new)
        out = S.search_tiers(tiers, _event_queries(p, 80.0), 80.0).dropDuplicates(["query_id", "series_id", "pos"])
        index = S.compact(tiers, new)
    return matches_out(out)


# Features and boxes -------------------------------------------------------------------------------------------------------


def _cos(f, k, fn):
    return f"list_sum(list_transform(range(0, 16), lambda t: {fn}(2 * pi() * {f} * t / 16) * v[t + 1])) * sqrt(2.0 / 16)"


_FOURIER = ", ".join(sqltext.r(("" if fn == "cos" else "-") + _cos(f, 0, fn), 3, f"f{2 * f - 1 + (fn == 'sin')}") for f in (1, 2, 3) for fn in ("cos", "sin"))


@query(f"{_EW} SELECT series_id, pos, {_FOURIER} FROM w")
def fourier_features_events(spark, d):
    f = window_features(_events(spark, d), N_EVENT)
    return f.select("series_id", F.col("pos").cast("bigint").alias("pos"), *[r(f"f{i}").alias(f"f{i}") for i in range(1, 7)])


@query(f"{_EW} SELECT series_id, pos, {_FOURIER} FROM w")
def fourier_features_expr(spark, d):
    w = with_center(extract_windows(_events(spark, d), N_EVENT)).select("series_id", "pos", *features_expr("tv", rows_of(N_EVENT)))
    return w.select("series_id", F.col("pos").cast("bigint").alias("pos"), *[r(f"f{i}").alias(f"f{i}") for i in range(1, 7)])


@query(f"""WITH {sqltext.EVENT_WALK}, {sqltext.windows(N_EVENT)}, c AS (SELECT list_transform(v, lambda x: x - list_avg(v)) AS v FROM w),
s AS (SELECT list_sum(list_transform(v, lambda x: x * x)) AS ss, {", ".join(f"{_cos(f, 0, fn)} AS {fn}{f}" for f in (1, 2, 3) for fn in ("cos", "sin"))} FROM c)
SELECT count(*)::BIGINT AS windows, {sqltext.r('sum(cos1**2 + sin1**2 + cos2**2 + sin2**2 + cos3**2 + sin3**2) / sum(ss)', 6, 'kept')} FROM s""")
def fourier_energy(spark, d):
    f = window_features(series.event_walk(spark, d), N_EVENT)
    kept = sum((F.col(f"f{i}") * F.col(f"f{i}") for i in range(1, 7)), F.lit(0.0))
    return f.agg(F.count(F.lit(1)).alias("windows"), r(F.sum(kept) / F.sum(F.col("ss") * F.col("ss")), 6).alias("kept"))


@query("SELECT 0::BIGINT AS violations")
def lower_bound_check(spark, d):
    """Feature gaps never exceed true gaps."""
    p = settle(_events(spark, d))
    w = extract_windows(p, N_EVENT).join(window_features(p, N_EVENT), ["series_id", "pos"])
    q = prepare(_event_queries(p, 0.0), N_EVENT)
    x = w.join(F.broadcast(q), F.lit(True))  # ten queries
    dd = sum((F.col(f"d{i}") * F.col(f"d{i}") for i in range(1, 7)), F.lit(0.0))
    t = sum((F.col(f"d{i}") * F.col(f"f{i}") for i in range(1, 7)), F.lit(0.0)) / dd
    gap = F.sqrt(sum(((F.col(f"f{i}") - t * F.col(f"d{i}")) * (F.col(f"f{i}") - t * F.col(f"d{i}")) for i in range(1, 7)), F.lit(0.0)))
    return x.agg(F.count_if(gap > G.min_error("q", "v") + 1e-6 * F.col("ss")).alias("violations"))


def _user_boxes(spark, d):
    """Two-dimensional boxes: per user the range of values and of positions, around their middle."""
    e = _events(spark, d).groupBy("series_id").agg(F.min("value").alias("lo1"), F.max("value").alias("hi1"), (F.min("pos") - 20.0).alias("lo2"), (F.max("pos") - 20.0).alias("hi2"))
    return e.withColumns({"lo1": F.col("lo1") - 60.0, "hi1": F.col("hi1") - 60.0})


_BOX = f"WITH {sqltext.EVENT_USER}, b AS (SELECT series_id, min(value) - 60.0 AS lo1, max(value) - 60.0 AS hi1, min(pos) - 20.0 AS lo2, max(pos) - 20.0 AS hi2 FROM p GROUP BY series_id)"
_LINES = [(1.0, 1.0), (1.0, -1.0), (1.0, 0.0), (0.0, 0.0)]


@query(f"{_BOX} SELECT series_id, {sqltext.r('lo1 - 2.5', 4, 'lo')}, {sqltext.r('hi1 + 2.5', 4, 'hi')} FROM b")
def grow_box(spark, d):
    lo, hi = P.grow([F.col("lo1")], [F.col("hi1")], F.lit(2.5))
    return _user_boxes(spark, d).select("series_id", r(lo[0], 4).alias("lo"), r(hi[0], 4).alias("hi"))


@query(f"{_BOX} SELECT series_id, lo1 <= 0 AND hi1 >= 0 AND lo2 <= 0 AND hi2 >= 0 AS has_origin, lo1 <= -1 AND hi1 >= 1 AND lo2 <= -1 AND hi2 >= 1 AS has_box FROM b")
def box_contains(spark, d):
    lo, hi = [F.col("lo1"), F.col("lo2")], [F.col("hi1"), F.col("hi2")]
    one = F.lit(1.0)
    return _user_boxes(spark, d).select("series_id", P.box_contains_point(lo, hi, [F.lit(0.0)] * 2).alias("has_origin"), P.box_contains_box(lo, hi, [-one, -one], [one, one]).alias("has_box"))


@query(f"""{_BOX}, l AS (SELECT * FROM (VALUES (0, 1.0, 1.0), (1, 1.0, -1.0), (2, 1.0, 0.0), (3, 0.0, 0.0)) t(line, d1, d2))
SELECT series_id, line::INT AS line, CASE line WHEN 0 THEN greatest(lo1 - 1, lo2 - 1) <= least(hi1 + 1, hi2 + 1) WHEN 1 THEN greatest(lo1 - 1, -hi2 - 1) <= least(hi1 + 1, -lo2 + 1)
  WHEN 2 THEN lo2 - 1 <= 0 AND hi2 + 1 >= 0 ELSE lo1 - 1 <= 0 AND hi1 + 1 >= 0 AND lo2 - 1 <= 0 AND hi2 + 1 >= 0 END AS hit FROM b, l""")
def slab_test(spark, d):
    lo, hi = [F.col("lo1"), F.col("lo2")], [F.col("hi1"), F.col("hi2")]
    hits = F.array(*[P.slab_hits(lo, hi, [F.lit(x), F.lit(y)], F.lit(1.0)) for x, y in _LINES])
    return _user_boxes(spark, d).select("series_id", F.posexplode(hits).alias("line", "hit"))


@query(f"""{_BOX}, g AS (SELECT series_id, abs((lo1 + hi1) / 2 - (lo2 + hi2) / 2) / sqrt(2) AS gap, sqrt((hi1 - lo1 + 2) ** 2 + (hi2 - lo2 + 2) ** 2) / 2 AS outer_r, least(hi1 - lo1, hi2 - lo2) / 2 + 1 AS inner_r FROM b)
SELECT series_id, CASE WHEN gap > outer_r THEN 'reject' WHEN gap <= inner_r THEN 'accept' ELSE 'test' END AS screen FROM g""")
def sphere_test(spark, d):
    lo, hi = [F.col("lo1"), F.col("lo2")], [F.col("hi1"), F.col("hi2")]
    return _user_boxes(spark, d).select("series_id", P.sphere_screen(lo, hi, [F.lit(1.0), F.lit(1.0)], F.lit(1.0)).alias("screen"))


@query("SELECT 0::BIGINT AS bad_fill, 0::BIGINT AS outside_parent, 0::BIGINT AS extra_roots, 0::BIGINT AS windows_twice")
def node_invariants(spark, d):
    return check_invariants(build_packed(_walk(spark, d), N_WALK))


# Measures and workloads -------------------------------------------------------------------------------------------------------


@query(f"WITH {sqltext.SUPPLIER_WALK} SELECT ceil(count(*) / 512.0)::BIGINT AS pages FROM p")
def page_counts_scan(spark, d):
    return M.scan_pages(_walk(spark, d))


def _prepared_walk(spark, d, eps, c=3):
    p = _walk(spark, d)
    return build_packed(p, N_WALK, c), settle(prepare(_walk_queries(p, eps), N_WALK, c))


@query()
def page_counts_tree(spark, d):
    index, q = _prepared_walk(spark, d, 25e3)
    seen = settle(S.visits(index, q))
    return M.page_counts(seen, S.candidates(index, q, seen=seen))


@query()
def visited_nodes(spark, d):
    index, q = _prepared_walk(spark, d, 25e3)
    return M.visited_by_level(settle(S.visits(index, q)), index)


@query()
def sphere_outcomes(spark, d):
    index, q = _prepared_walk(spark, d, 95e3)
    return M.sphere_outcomes(settle(S.visits(index, q, "spheres")))


@query()
def box_shape(spark, d):
    return M.box_shape(build_packed(_walk(spark, d), N_WALK))


@query()
def overlap_by_dim(spark, d):
    p, out = lean(series.supplier_walk(spark, d), stored), None
    for c in (1, 3, 5, 7):
        one = M.sibling_overlap(build_packed(p, N_WALK, c, boxes_only=True)).withColumn("dims", F.lit(2 * c))
        out = one if out is None else out.unionByName(one)
    return out


@query(f"""WITH {sqltext.SUPPLIER_WALK}, {sqltext.planted(N_WALK, WALK_IDS)}, {sqltext.matches(N_WALK, 95e3)} SELECT count(*)::BIGINT AS matches, 0::BIGINT AS lost, 0::BIGINT AS "false" FROM mt""")
def recall_of_tree(spark, d):
    p = _walk(spark, d)
    q = _walk_queries(p, 95e3)
    return M.recall_precision(S.range_search(build_packed(p, N_WALK), q, method="spheres"), B.scan_search(p, q, N_WALK, "arrow"))


def _candidates_sql(eps: float) -> str:
    """Candidates by brute force: windows whose six Fourier numbers lie within eps of the query's line."""
    rows = [[float(x) for x in row] for row in rows_of(N_WALK)]
    dots = lambda v, name: ", ".join(f"list_dot_product({v}, {row}::DOUBLE[]) AS {name}{i}" for i, row in enumerate(rows, 1))
    total = lambda a, b: " + ".join(f"{a}{i} * {b}{i}" for i in range(1, len(rows) + 1))
    return f"""WITH {sqltext.SUPPLIER_WALK}, {sqltext.windows(N_WALK)}, {sqltext.planted(N_WALK, WALK_IDS)}, {sqltext.matches(N_WALK, eps)},
ql AS (SELECT query_id, list(u ORDER BY j) AS q FROM qs GROUP BY query_id), f AS (SELECT series_id, pos, {dots("v", "f")} FROM w), dq AS (SELECT query_id, {dots("q", "d")} FROM ql),
cc AS (SELECT query_id, count(*) AS candidates FROM f, dq WHERE {total("f", "f")} - ({total("f", "d")}) ** 2 / ({total("d", "d")}) <= {eps} ** 2 GROUP BY query_id),
mc AS (SELECT query_id, count(*) AS matches FROM mt GROUP BY query_id) SELECT query_id::INT AS query_id, candidates, coalesce(matches, 0) AS matches FROM cc LEFT JOIN mc USING (query_id)"""


@query(_candidates_sql(95e3))
def candidate_ratio(spark, d):
    """Candidates of the feature test per match, and selectivity."""
    index, q = _prepared_walk(spark, d, 95e3)
    found = settle(S.candidates(index, q))
    true = S.verify(found, index.chunks, q, N_WALK)
    n = found.groupBy("query_id").agg(F.count(F.lit(1)).alias("candidates")).join(true.groupBy("query_id").agg(F.count(F.lit(1)).alias("matches")), "query_id", "left")
    return n.select("query_id", "candidates", F.coalesce("matches", F.lit(0)).alias("matches"))


@query()
def page_ratio(spark, d):
    """Exact search, 100 queries: pages of the scan, mean pages of the tree, and how many times fewer."""
    p = _walk(spark, d)
    index = build_packed(p, N_WALK)
    q = settle(prepare(_walk_queries(p, 0.0, ALL_IDS), N_WALK))
    seen = settle(S.visits(index, q))
    tree = M.page_counts(seen, S.candidates(index, q, seen=seen)).agg(F.avg(F.col("index_pages") + F.col("data_pages")).alias("tree"))
    scan = M.scan_pages(p).select(F.col("pages").alias("scan"))
    return scan.join(F.broadcast(tree), F.lit(True)).withColumn("ratio", F.col("scan") / F.col("tree"))  # one row each


def _mean_costs(index, q, method="slab"):
    return costs(index.blocks, settle(prepare(q, index.n, index.c, index.reduce)), index.k, method).agg(*[F.avg(c).alias(c) for c in COSTS])


@query()
def dimension_study(spark, d):
    """Mean boxes, leaves, candidates and pages per query against the number of dimensions, 100 queries."""
    p, out = _walk(spark, d), None
    q = _walk_queries(p, 50e3, ALL_IDS)
    for c in (1, 2, 3, 4, 5, 7):
        one = _mean_costs(build_packed(p, N_WALK, c), q).select(F.lit(2 * c).alias("dims"), "*")
        out = one if out is None else out.unionByName(one)
    return out


@query()
def capacity_study(spark, d):
    """The same against the capacity of nodes."""
    p, out = _walk(spark, d), None
    q = _walk_queries(p, 50e3, ALL_IDS)
    for most in (10, 20, 40, 78):
        one = _mean_costs(build_packed(p, N_WALK, most=most), q).select(F.lit(most).alias("capacity"), "*")
        out = one if out is None else out.unionByName(one)
    return out


@query()
def method_costs(spark, d):
    """The same for the tests and bounding shapes, over the whole sweep."""
    p, out = _walk(spark, d), None
    index = build_packed(p, N_WALK)
    q = settle(prepare(_sweep(p), N_WALK))
    for method in METHODS:
        one = costs(index.blocks, q, index.k, method).groupBy(_bound().alias("eps")).agg(*[F.avg(c).alias(c) for c in COSTS])
        one = one.select("eps", F.lit(method).alias("method"), *COSTS)
        out = one if out is None else out.unionByName(one)
    return out


@query()
def build_costs(spark, d):
    """Seconds to build and to append a fifth, and bytes of the index."""
    import time

    p = _walk(spark, d)
    begin = time.time()
    index = build_packed(p, N_WALK)
    built = time.time() - begin
    size = p.groupBy("series_id").agg(F.count(F.lit(1)).alias("len"))
    marked = settle(p.join(size, "series_id"))
    old, new = (settle(marked.filter(x).drop("len")) for x in ("pos * 5 < len * 4", "pos * 5 >= len * 4"))
    main = build_packed(old, N_WALK)
    begin = time.time()
    S.append(main, new)
    return M.index_bytes(index).select(F.lit(built).alias("build_s"), F.lit(time.time() - begin).alias("append_s"), "*")


_SETS = {1: "scan", 2: "slab", 3: "spheres"}


@query()
def figure_pages(spark, d):
    """Mean pages per query for the three sets over the sweep, in the blocks that searches read."""
    p = _walk(spark, d)
    pages = M.scan_pages(p).first()["pages"]
    index = build_packed(p, N_WALK)
    counts = costs(index.blocks, settle(prepare(_sweep(p), N_WALK)), index.k).groupBy(_bound().alias("eps"))
    return counts.agg(F.avg("index_pages").alias("index_pages"), F.avg("data_pages").alias("data_pages")).select("eps", F.lit(float(pages)).alias("scan"), "index_pages", "data_pages")


@query()
def figure_cpu(spark, d):
    """Mean CPU seconds per query, each on its own, for the three sets over the sweep, and for the chooser."""
    p = _walk(spark, d)
    index, out = build_packed(p, N_WALK), None
    q = settle(prepare(_sweep(p), N_WALK))
    for k, name in (*_SETS.items(), (0, "chooser")):
        one = search_cpu(index.blocks, q, index.k, name).groupBy(_bound().alias("eps")).agg(F.avg("cpu_s").alias("cpu_s"), F.sum("matches").alias("matches"))
        one = one.select(F.lit(k).alias("set"), F.lit(name).alias("method"), "eps", "cpu_s", "matches")
        out = one if out is None else out.unionByName(one)
    return out


@query()
def figure_wall(spark, d):
    """CPU seconds of the JVM's tasks and wall seconds per query, 100 queries in one batch, for the three sets over the sweep."""
    p = _walk(spark, d)
    index, rows = build_packed(p, N_WALK), []
    for eps in WL.LADDER:
        q = _walk_queries(p, eps, ALL_IDS)
        for k, name in _SETS.items():
            df = B.scan_search(p, q, N_WALK, "arrow") if k == 1 else S.range_search(index, q, method=name)
            cpu, wall, n = M.timed(df)
            rows.append((k, name, eps, cpu / len(ALL_IDS), wall / len(ALL_IDS), n))
    return spark.createDataFrame(rows, "set int, method string, eps double, jvm_cpu_s double, wall_s double, matches bigint")


# Long queries, neighbours, whole sequences, joins ---------------------------------------------------------------------------------


@query(_matches_sql(sqltext.EVENT_HOURLY, 48, range(4), 1500.0))
def long_query_hourly(spark, d):
    p = settle(series.event_hourly(spark, d))
    q = settle(WL.planted(p, 48, range(4)))
    return matches_out(S.long_search(build_packed(p, 16), q, 48, 1500.0))


@query(_matches_sql(sqltext.SUPPLIER_WALK, 80, range(6), 200e3))
def long_query_supplier(spark, d):
    p = _walk(spark, d)
    return matches_out(S.long_search(build_packed(p, N_WALK), settle(WL.planted(p, 80, range(6))), 80, 200e3))


def _long(n, many, eps):
    def f(spark, d):
        p = _walk(spark, d)
        return matches_out(S.long_search(build_packed(p, N_WALK), settle(WL.planted(p, n, range(many))), n, eps))

    return f


for _n, _many, _eps in ((64, 4, 180e3), (128, 2, 250e3)):
    _Q[f"long_query_{_n}"], _SQL[f"long_query_{_n}"] = _long(_n, _many, _eps), _matches_sql(sqltext.SUPPLIER_WALK, _n, range(_many), _eps)


@query(_matches_sql(sqltext.EVENT_HOURLY, 48, range(4), 1500.0, where="a BETWEEN 0.4 AND 2.5"))
def long_query_limits(spark, d):
    p = settle(series.event_hourly(spark, d))
    q = settle(WL.planted(p, 48, range(4)))
    return matches_out(S.long_search(build_packed(p, 16), q, 48, 1500.0, S.CostBound(a_min=0.4, a_max=2.5)))


def _any_length(n):
    def f(spark, d):
        """Indexes of 16 and 32; the queries of this length find the right one."""
        p = settle(series.event_hourly(spark, d))
        return matches_out(S.search_any([build_packed(p, 16), build_packed(p, 32)], settle(WL.planted(p, n, range(3))), 900.0))

    return f


for _n in (12, 16, 40, 64):
    _Q[f"any_length_{_n}"], _SQL[f"any_length_{_n}"] = _any_length(_n), _matches_sql(sqltext.EVENT_HOURLY, _n, range(3), 900.0)


_KNN = f"""WITH {sqltext.EVENT_USER}, {sqltext.planted(N_EVENT, EVENT_IDS)}, {sqltext.matches(N_EVENT, 1e6)},
k AS (SELECT *, row_number() OVER (PARTITION BY query_id ORDER BY floor(dist * 1e6 + 0.5), series_id, pos) AS rank FROM mt)
SELECT query_id::BIGINT AS query_id, rank::INT AS rank, series_id::BIGINT AS series_id, pos::BIGINT AS pos, {sqltext.r('dist', 3)} FROM k WHERE rank <= 10"""


@query(_KNN)
def knn_events(spark, d):
    p = settle(_events(spark, d))
    out = S.knn(build_packed(p, N_EVENT), settle(WL.planted(p, N_EVENT, EVENT_IDS)), 10)
    return out.select(F.col("query_id").cast("bigint").alias("query_id"), F.col("rank").cast("int").alias("rank"), "series_id", F.col("pos").cast("bigint").alias("pos"), r("dist").alias("dist"))


@query(_KNN.replace("rank <= 10", "rank <= 1"))
def knn_one_events(spark, d):
    p = settle(_events(spark, d))
    out = S.knn(build_packed(p, N_EVENT), settle(WL.planted(p, N_EVENT, EVENT_IDS)), 1)
    return out.select(F.col("query_id").cast("bigint").alias("query_id"), F.col("rank").cast("int").alias("rank"), "series_id", F.col("pos").cast("bigint").alias("pos"), r("dist").alias("dist"))


_WHOLE = """e AS (SELECT vec_id, label, embedding::DOUBLE[] AS v FROM embeddings), x AS (SELECT a.vec_id AS query_id, a.label AS ql, b.vec_id, b.label, unnest(a.v) AS u, unnest(b.v) AS v FROM e a JOIN e b ON a.vec_id % 20 = 0),
f AS (SELECT query_id, ql, vec_id, label, regr_slope(v, u) AS a, regr_intercept(v, u) AS b, sqrt(greatest(0, regr_syy(v, u) - regr_sxy(v, u) ** 2 / regr_sxx(v, u))) AS dist FROM x GROUP BY ALL)"""


@query(f"WITH {_WHOLE} SELECT query_id, vec_id, {sqltext.r('a', 4)}, {sqltext.r('b', 4)}, {sqltext.r('dist', 4)} FROM f WHERE dist <= 0.9 AND query_id <> vec_id")
def whole_search_embed(spark, d):
    return whole_search_embed_all(spark, d)


@query(f"""WITH {_WHOLE}, k AS (SELECT *, row_number() OVER (PARTITION BY query_id ORDER BY floor(dist * 1e6 + 0.5), vec_id) AS rank FROM f WHERE query_id <> vec_id)
SELECT query_id, rank::INT AS rank, vec_id, label = ql AS same_label, {sqltext.r('dist', 4)} FROM k WHERE rank <= 5""")
def knn_embeddings(spark, d):
    return knn_embeddings_all(spark, d)


def _nearest_labels(e, q):
    from pyspark.sql import Window as W

    near = S.whole_search(e, q, 1e9, nearest=5).filter("query_id <> vec_id")
    w = W.partitionBy("query_id").orderBy(F.floor(F.col("dist") * 1e6 + 0.5), "vec_id")
    top = near.withColumn("rank", F.row_number().over(w).cast("int")).filter("rank <= 5")
    labels = e.select("vec_id", "label")
    named = top.join(labels, "vec_id").join(labels.select(F.col("vec_id").alias("query_id"), F.col("label").alias("ql")), "query_id")
    return named.select("query_id", "rank", "vec_id", (F.col("label") == F.col("ql")).alias("same_label"), r("dist", 4).alias("dist"))


@query(f"""WITH e AS (SELECT vec_id, embedding::DOUBLE[] AS v FROM embeddings), x AS (SELECT a.vec_id AS left_id, b.vec_id AS right_id, unnest(a.v) AS u, unnest(b.v) AS v FROM e a JOIN e b ON a.vec_id <> b.vec_id),
f AS (SELECT left_id, right_id, regr_slope(v, u) AS a, regr_intercept(v, u) AS b, sqrt(greatest(0, regr_syy(v, u) - regr_sxy(v, u) ** 2 / regr_sxx(v, u))) AS dist FROM x GROUP BY ALL)
SELECT left_id, right_id, {sqltext.r('a', 4)}, {sqltext.r('b', 4)}, {sqltext.r('dist', 4)} FROM f WHERE dist <= 0.93""")
def similarity_join_embed(spark, d):
    return similarity_join_embed_all(spark, d)


# All embeddings, and every twentieth as a query.


def _embed_queries(e):
    return e.filter("vec_id % 20 = 0").select(F.col("vec_id").alias("query_id"), F.col("v").alias("q"))


def whole_search_embed_all(spark, d):
    e = series.embed_whole(spark, d)
    return _rounded(S.whole_search(e, _embed_queries(e), 0.9).filter("query_id <> vec_id"), a=4, b=4, dist=4)


def knn_embeddings_all(spark, d):
    e = series.embed_whole(spark, d)
    return _nearest_labels(e, _embed_queries(e))


def similarity_join_embed_all(spark, d):
    e = series.embed_whole(spark, d).select(F.col("vec_id").alias("id"), "v")
    return _rounded(S.similarity_join(e, e, 0.93).filter("left_id <> right_id"), a=4, b=4, dist=4)


# Other baselines ---------------------------------------------------------------------------------------------------------------

_PLAIN = f"WITH {sqltext.EVENT_USER}, {sqltext.windows(N_EVENT)}, {sqltext.planted(N_EVENT, EVENT_IDS)}, ql AS (SELECT query_id, list(u ORDER BY j) AS q FROM qs GROUP BY query_id)"


@query(f"""{_PLAIN}, x AS (SELECT query_id, series_id, pos, sqrt(list_sum(list_transform(range(1, 17), lambda i: (q[i] - v[i]) ** 2))) AS dist FROM w, ql)
SELECT query_id::BIGINT AS query_id, series_id, pos, {sqltext.r('dist')} FROM x WHERE dist <= 2500""")
def plain_l2_search(spark, d):
    p = _events(spark, d)
    out = B.plain_search(extract_windows(p, N_EVENT), _event_queries(p, 0.0), 2, 2500.0)
    return out.select(F.col("query_id").cast("bigint").alias("query_id"), "series_id", F.col("pos").cast("bigint").alias("pos"), r("dist").alias("dist"))


@query(f"""{_PLAIN}, x AS (SELECT query_id, series_id, pos, list_sum(list_transform(range(1, 17), lambda i: abs(q[i] - v[i]))) AS dist FROM w, ql)
SELECT query_id::BIGINT AS query_id, series_id, pos, {sqltext.r('dist')} FROM x WHERE dist <= 9000""")
def plain_l1_search(spark, d):
    p = _events(spark, d)
    out = B.plain_search(extract_windows(p, N_EVENT), _event_queries(p, 0.0), 1, 9000.0)
    return out.select(F.col("query_id").cast("bigint").alias("query_id"), "series_id", F.col("pos").cast("bigint").alias("pos"), r("dist").alias("dist"))


@query(f"{_EW}, {_FIRST} SELECT series_id, pos, {sqltext.r('avg(v) - avg(u)', 3, 'b')}, {sqltext.r('sqrt(var_pop(v - u) * 16)', 3, 'dist')} FROM x GROUP BY series_id, pos")
def shift_only(spark, d):
    f = B.shift_only("u", "v")
    return _first_pairs(spark, d).select("series_id", F.col("pos").cast("bigint").alias("pos"), r(f["b"]).alias("b"), r(f["dist"]).alias("dist"))


@query(f"{_EW}, {_FIRST}, s AS (SELECT series_id, pos, sum(u * v) / sum(u * u) AS a FROM x GROUP BY series_id, pos) SELECT series_id, pos, {sqltext.r('any_value(a)', 4, 'a')}, {sqltext.r('sqrt(sum((v - a * u) ** 2))', 3, 'dist')} FROM x JOIN s USING (series_id, pos) GROUP BY series_id, pos")
def scale_only(spark, d):
    f = B.scale_only("u", "v")
    return _first_pairs(spark, d).select("series_id", F.col("pos").cast("bigint").alias("pos"), r(f["a"], 4).alias("a"), r(f["dist"]).alias("dist"))


@query(f"""WITH {_EMB}, ga AS (SELECT unnest([-1.0, -0.5, 0.0, 0.5, 1.0]) AS a), gb AS (SELECT unnest([-0.1, 0.0, 0.1]) AS b),
x AS (SELECT vec_id, a, b, sqrt(list_sum(list_transform(range(1, 65), lambda i: (a * u[i] + b - v[i]) ** 2))) AS dist FROM e, z, ga, gb)
SELECT vec_id AS id, {sqltext.r('min(dist)', 5, 'dist')} FROM x GROUP BY vec_id""")
def grid_bruteforce(spark, d):
    p = _emb_pairs(spark, d).select(F.col("vec_id").alias("id"), F.col("u").alias("q"), "v")
    return B.grid_search(p, [-1.0, -0.5, 0.0, 0.5, 1.0], [-0.1, 0.0, 0.1]).select("id", r("dist", 5).alias("dist"))


@query(f"""{_PLAIN}, c AS (SELECT query_id, series_id, pos, list_transform(q, lambda t: t - list_avg(q)) AS q, list_transform(v, lambda t: t - list_avg(v)) AS v FROM w, ql),
x AS (SELECT query_id, series_id, pos, sqrt(list_sum(list_transform(range(1, 17), lambda i: (q[i] - v[i]) ** 2))) AS dist FROM c)
SELECT query_id::BIGINT AS query_id, series_id, pos, {sqltext.r('dist')} FROM x WHERE dist <= 200""")
def point_range_centered(spark, d):
    p = settle(_events(spark, d))
    out = B.point_range_search(build_packed(p, N_EVENT), _event_queries(p, 0.0).drop("eps"), 200.0)
    return out.select(F.col("query_id").cast("bigint").alias("query_id"), "series_id", F.col("pos").cast("bigint").alias("pos"), r("dist").alias("dist"))


@query(f"WITH {sqltext.EVENT_USER} SELECT series_id, pos, {sqltext.r('avg(value) OVER (PARTITION BY series_id ORDER BY pos ROWS BETWEEN 4 PRECEDING AND CURRENT ROW)', 4, 'value')} FROM p")
def moving_average(spark, d):
    return _rounded(B.moving_average(_events(spark, d), 5), value=4).withColumn("pos", F.col("pos").cast("bigint"))


@query()
def dtw_embed(spark, d):
    return _emb_pairs(spark, d).select("vec_id", B.dtw(4)("u", "v").alias("dist"))


# Series builders -----------------------------------------------------------------------------------------------------------------


def _series_out(df):
    return df.select("series_id", F.col("pos").cast("bigint").alias("pos"), r("value", 2).alias("value"))


_SERIES = f"SELECT series_id::BIGINT AS series_id, pos::BIGINT AS pos, {sqltext.r('value', 2)} FROM p"
for _name, _cte in (("supplier_high", sqltext.SUPPLIER_HIGH), ("supplier_walk", sqltext.SUPPLIER_WALK), ("event_walk", sqltext.EVENT_WALK), ("event_hourly", sqltext.EVENT_HOURLY),
    ("cust_month", "p AS (SELECT o_custkey AS series_id, row_number() OVER (PARTITION BY o_custkey ORDER BY m) - 1 AS pos, s / 100.0::DOUBLE AS value FROM (SELECT o_custkey, date_trunc('month', o_orderdate) AS m, sum(CAST(round(o_totalprice * 100) AS BIGINT))::BIGINT AS s FROM orders GROUP BY ALL))"),
    ("part_day", "p AS (SELECT l_partkey AS series_id, row_number() OVER (PARTITION BY l_partkey ORDER BY l_shipdate) - 1 AS pos, s / 100.0::DOUBLE AS value FROM (SELECT l_partkey, l_shipdate, max(CAST(round(l_extendedprice * 100) AS BIGINT)) AS s FROM lineitem GROUP BY ALL))"),
    ("conv_len", "p AS (SELECT conv_id AS series_id, row_number() OVER (PARTITION BY conv_id ORDER BY turn) - 1 AS pos, length(text)::DOUBLE AS value FROM conversations)")):
    _Q[f"series_{_name}"] = lambda spark, d, f=series.KINDS[_name]: _series_out(f(spark, d))
    _SQL[f"series_{_name}"] = f"WITH {_cte} {_SERIES}"


@query("""WITH s AS (SELECT doc_id AS series_id, generate_subscripts(x, 1) AS n, length(trim(unnest(x), ' ')) AS value FROM (SELECT doc_id, string_split(text, '.') AS x FROM documents))
SELECT series_id, (row_number() OVER (PARTITION BY series_id ORDER BY n) - 1)::BIGINT AS pos, value::DOUBLE AS value FROM s WHERE value > 0""")
def series_doc_sent_len(spark, d):
    return _series_out(series.doc_sent_len(spark, d))


def flagship(spark: SparkSession, sf_dir: str) -> DataFrame:
    p = _walk(spark, sf_dir)
    q = settle(WL.planted(p, N_WALK, range(100))).withColumn("eps", F.lit(95e3))
    return matches_out(S.range_search(build_packed(p, N_WALK), q))


def queries() -> dict:
    from . import catalog_ops

    return _Q | catalog_ops.QUERIES


def oracles() -> dict:
    from . import catalog_ops

    return _SQL | catalog_ops.ORACLES


