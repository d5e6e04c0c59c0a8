"""Every method, variant, baseline, measure and workload as a query, with a DuckDB text where SQL can say it."""

from __future__ import annotations

from collections.abc import Callable

from pyspark.sql import DataFrame, SparkSession
from pyspark.sql import functions as F

from varietywin.config import Closeness, Score, SearchSpec
from varietywin.functions import geometry, score, sqlapi
from varietywin.operators import cells, groups, relational
from varietywin.plans import measures, methods, oracle, unitsize, workloads
from varietywin.sources import views
from varietywin.streaming import live

Query = Callable[[SparkSession, str], DataFrame]
_QUERIES: dict[str, Query] = {}
_SQL: dict[str, str] = {}
K = 20
OA, OB, OD = workloads.SETTINGS["orders"]
EA, EB, ED = workloads.SETTINGS["events"]
CA, CB, CD = workloads.SETTINGS["clustered"]
UA, UB, UD = workloads.SETTINGS["customer"]
_VIEWS = {
    "city": (views.poi_city, oracle.city()),
    "clustered": (views.poi_city_clustered, oracle.clustered()),
    "orders": (views.poi_orders, oracle.ORDERS),
    "events": (views.poi_events, oracle.EVENTS),
    "embed": (views.poi_embed, oracle.EMBED),
    "customer": (views.poi_customer, oracle.CUSTOMER),
    "docs": (views.poi_docs, oracle.DOCS),
}


def _add(name: str, query: Query, sql: str | None = None) -> None:
    _QUERIES[name] = query
    if sql:
        _SQL[name] = sql


def _spec(name: str, **more) -> SearchSpec:
    a, b, delta = workloads.SETTINGS[name]
    return SearchSpec(a, b, Closeness(delta), **more)


def _short(regions: DataFrame) -> DataFrame:
    return regions.select("x_lo", "x_hi", "y_lo", "y_hi", "n_objects", "n_categories", F.round("spread", 6).alias("spread"), F.round("exponent", 6).alias("exponent"), "rank")


# Views and data summaries.
for _name, (_view, _text) in _VIEWS.items():
    if _name in ("city", "clustered"):
        _add(f"poi_{_name}", lambda s, d, v=_view: v(s, d).select("x", "y", "cat"), f"SELECT x, y, cat FROM ({_text})")
    else:
        _add(f"poi_{_name}", lambda s, d, v=_view: v(s, d), _text)
_add("poi_customer_region", lambda s, d: views.poi_customer(s, d, "r_name"), oracle.CUSTOMER_REGION)
_add("poi_city_labels", lambda s, d: views.poi_city(s, d, 7).groupBy("cat").agg(F.count("*").alias("n")), f"SELECT cat, count(*) AS n FROM ({oracle.city(7)}) GROUP BY cat")


def data_summary(spark: SparkSession, sf_dir: str) -> DataFrame:
    out = None
    for name, (view, _) in _VIEWS.items():
        row = measures.summary(view(spark, sf_dir), name).withColumns({c: F.round(c, 6) for c in ("width", "height")})
        out = row if out is None else out.unionByName(row)
    return out


_add(
    "data_summary",
    data_summary,
    " UNION ALL ".join(f"SELECT '{n}' AS dataset, count(*) AS n, round((max(x) - min(x))::DOUBLE, 6) AS width, round((max(y) - min(y))::DOUBLE, 6) AS height, count(DISTINCT cat) AS n_cat FROM ({t})" for n, (_, t) in _VIEWS.items()),
)
_add(
    "unit_rectangle",
    lambda s, d: unitsize.unit_rectangle(views.poi_city(s, d), [1, 4, 8, 100], "city").select("dataset", "k", F.round("a", 6).alias("a"), F.round("b", 6).alias("b")),
    f"WITH p AS ({oracle.city()}), s AS (SELECT count(*) AS n, (max(x)-min(x))::DOUBLE AS w, (max(y)-min(y))::DOUBLE AS h FROM p) SELECT 'city' AS dataset, k::DOUBLE AS k, round(k*w/n, 6) AS a, round(k*h/n, 6) AS b FROM s, (VALUES (1.0::DOUBLE),(4),(8),(100)) v(k)",
)

# Neighbourhoods, anchors and maximal groups.
_add("neighbours", lambda s, d: groups.neighbours(views.poi_orders(s, d), OA, OB).select("i", "j", "catj"), f"WITH poi AS ({oracle.ORDERS}) SELECT p.id AS i, q.id AS j, q.cat AS catj FROM poi p JOIN poi q ON q.x BETWEEN p.x - {OA} AND p.x + {OA} AND q.y BETWEEN p.y - {OB} AND p.y + {OB}")
_add("close_pairs", lambda s, d: methods.close_pairs(views.poi_orders(s, d), _spec("orders")).select("i", "j"), f"WITH poi AS ({oracle.ORDERS}) SELECT p.id AS i, q.id AS j FROM poi p JOIN poi q ON p.cat = q.cat AND p.id < q.id AND q.x BETWEEN p.x - {OD} AND p.x + {OD} WHERE (p.x-q.x)*(p.x-q.x) + (p.y-q.y)*(p.y-q.y) <= {OD * OD}")
_add("close_pairs_clustered", lambda s, d: methods.close_pairs(views.poi_city_clustered(s, d), _spec("clustered")).agg(F.count("*").alias("n")), f"WITH poi AS ({oracle.clustered()}) SELECT count(*) AS n FROM poi p JOIN poi q ON p.cat = q.cat AND p.id < q.id AND q.x BETWEEN p.x - {CD} AND p.x + {CD} WHERE (p.x-q.x)*(p.x-q.x) + (p.y-q.y)*(p.y-q.y) <= {CD * CD}")


_add("anchors", lambda s, d: methods.formed_groups(views.poi_events(s, d), EA, EB), f"{oracle.groups(oracle.EVENTS, EA, EB)} SELECT x_lo, x_hi, y_lo, y_hi, n_objects::INTEGER AS n_objects FROM boxed")
for _name, _text in (("orders", oracle.ORDERS), ("clustered", oracle.clustered()), ("events", oracle.EVENTS)):
    _a, _b, _ = workloads.SETTINGS[_name]
    _add(f"maximal_groups_{_name}", lambda s, d, n=_name, a=_a, b=_b: methods.maximal_groups(_VIEWS[n][0](s, d), a, b), f"{oracle.groups(_text, _a, _b)} SELECT x_lo, x_hi, y_lo, y_hi, n_objects::INTEGER AS n_objects, n_categories::INTEGER AS n_categories FROM grp")
_add("anchored_by_range_frame", lambda s, d: relational.maximal_by_frame(views.poi_events(s, d), EA, EB), f"{oracle.groups(oracle.EVENTS, EA, EB)}, own AS (SELECT DISTINCT xi AS x_lo, i, yj AS y_lo FROM nb WHERE xj >= xi AND yj <= yi) SELECT DISTINCT o.x_lo, o.y_lo, n_objects FROM own o JOIN boxed USING (x_lo, y_lo)")
_add("sweep_turns", lambda s, d: relational.edge_turns(views.poi_events(s, d), EA), f"WITH poi AS ({oracle.EVENTS}), e AS (SELECT cat, 2*x - {EA} AS edge, 0 AS upper, id FROM poi UNION ALL SELECT cat, 2*x + {EA}, 1, id FROM poi), t AS (SELECT *, lag(upper) OVER (PARTITION BY cat ORDER BY edge, upper, id) AS before FROM e) SELECT cat, count(*) AS n_turns FROM t WHERE upper = 1 AND before = 0 GROUP BY cat")

# Readings of the closeness rule.
for _scope, _lone in (("any", "fail"), ("each", "fail"), ("each", "pass"), ("each_required", "fail"), ("all_pairs", "fail")):
    _key = f"closeness_{_scope}" + ("_lone_pass" if _lone == "pass" else "")
    _add(
        _key,
        lambda s, d, sc=_scope, lo=_lone: methods.late_filter(views.poi_events(s, d), SearchSpec(EA, EB, Closeness(ED * 2, sc, lo)), members=False),
        f"{oracle.groups(oracle.EVENTS, EA, EB)}, {oracle.passing(ED * 2, _scope, _lone)} SELECT x_lo, x_hi, y_lo, y_hi, n_objects::INTEGER AS n_objects, n_categories::INTEGER AS n_categories FROM grp JOIN ok USING (x_lo, y_lo)",
    )
_add(
    "closeness_off_at_diagonal",
    lambda s, d: methods.striped(views.poi_orders(s, d), SearchSpec(OA, OB, Closeness(50.0))).groupBy("n_categories").agg(F.count("*").alias("n_regions")),
    f"{oracle.groups(oracle.ORDERS, OA, OB)} SELECT n_categories::INTEGER AS n_categories, count(*) AS n_regions FROM grp GROUP BY 1",
)

# Objective.


def label_distances(spark: SparkSession, sf_dir: str) -> DataFrame:
    found = methods.early_filter(views.poi_orders(spark, sf_dir), _spec("orders"), members=False, pairs=True)
    return found.select("x_lo", "y_lo", F.explode("pairs").alias("p")).select("x_lo", "y_lo", "p.m", "p.n", F.round("p.d", 6).alias("d"))


_add("label_distances", label_distances, f"{oracle.groups(oracle.ORDERS, OA, OB)}, {oracle.passing(OD)}, {oracle.scored()} SELECT x_lo, y_lo, m, n, round(d, 6) AS d FROM dist JOIN ok USING (x_lo, y_lo)")
for _norm in ("global", "present", "pairs"):
    _add(f"spread_{_norm}", lambda s, d, n=_norm: _short(methods.search(views.poi_orders(s, d), _spec("orders", score=Score(norm=n)), "early_filter", k=None)), oracle.regions(oracle.ORDERS, OA, OB, OD, None, _norm))
_add("penalty", lambda s, d: methods.search(views.poi_orders(s, d), _spec("orders"), "early_filter", k=None).select("x_lo", "y_lo", F.round(-F.log("penalty"), 6).alias("exponent"), "win_x", "win_y", F.concat_ws(",", "cats").alias("cats"), F.round("closest_same", 6).alias("closest_same")), f"{oracle.groups(oracle.ORDERS, OA, OB)}, {oracle.passing(OD)}, {oracle.scored()}, cl AS (SELECT p.x_lo, p.y_lo, min(sqrt({oracle._D2}::DOUBLE)) AS c FROM {oracle._SAME} GROUP BY ALL), cs AS (SELECT x_lo, y_lo, string_agg(DISTINCT cat, ',' ORDER BY cat) AS cats FROM mem GROUP BY ALL) SELECT x_lo, y_lo, round(n_categories*(n_categories-1)/2 + exp(-spread), 6) AS exponent, (x_lo+x_hi)/2.0::DOUBLE AS win_x, (y_lo+y_hi)/2.0::DOUBLE AS win_y, cats, round(c, 6) AS closest_same FROM scored LEFT JOIN cl USING (x_lo, y_lo) JOIN cs USING (x_lo, y_lo)")
_add("generalised_dual", lambda s, d: _short(methods.search(views.poi_events(s, d), SearchSpec(EA, EB, Closeness(ED, side="across"), Score(objective="within")), "late_filter", k=K)), oracle.regions(oracle.EVENTS, EA, EB, ED, K, objective="within", side="across"))
for _metric in ("manhattan", "chebyshev"):
    _dist = "abs(p.x-q.x) + abs(p.y-q.y)" if _metric == "manhattan" else "greatest(abs(p.x-q.x), abs(p.y-q.y))"
    _add(
        f"metric_{_metric}",
        lambda s, d, m=_metric: methods.late_filter(views.poi_orders(s, d), SearchSpec(OA, OB, Closeness(OD), Score(metric=m))).drop("members"),
        f"{oracle.groups(oracle.ORDERS, OA, OB)}, ok AS (SELECT DISTINCT p.x_lo, p.y_lo FROM {oracle._SAME} WHERE {_dist} <= {OD}) SELECT x_lo, x_hi, y_lo, y_hi, n_objects::INTEGER AS n_objects, n_categories::INTEGER AS n_categories FROM grp JOIN ok USING (x_lo, y_lo)",
    )


def haversine_pairs(spark: SparkSession, sf_dir: str) -> DataFrame:
    """Same-label pairs within 300 km, vectors read as degrees."""
    p = views.poi_embed(spark, sf_dir).withColumn("x", F.col("x") * 100).withColumn("y", F.col("y") * 80)
    near = cells.close_points(p, p, 30.0, 3.0, ["cat"]).where("id < id_r")
    metres = geometry.distance("haversine", F.col("x"), F.col("y"), F.col("x_r"), F.col("y_r"))
    return near.select(F.col("id").alias("i"), F.col("id_r").alias("j"), F.round(metres, 3).alias("metres")).where("metres <= 300000")


_HAV = "2*6371008.8*asin(sqrt(least(1.0, pow(sin((radians(p.y)-radians(q.y))/2),2) + cos(radians(p.y))*cos(radians(q.y))*pow(sin((radians(p.x)-radians(q.x))/2),2))))"
_add("haversine_pairs", haversine_pairs, f"WITH e AS ({oracle.EMBED}), poi AS (SELECT id, x*100 AS x, y*80 AS y, cat FROM e) SELECT p.id AS i, q.id AS j, round({_HAV}, 3) AS metres FROM poi p JOIN poi q ON p.cat = q.cat AND p.id < q.id WHERE round({_HAV}, 3) <= 300000")

# Methods.
for _method in ("late_filter", "early_filter", "striped", "tiled", "kernel"):
    for _name in ("orders", "clustered"):
        _a, _b, _d = workloads.SETTINGS[_name]
        _key = "kernel_striped" if _method == "kernel" else _method
        _add(f"{_key}_{_name}", lambda s, d, m=_method, n=_name: _short(methods.search(_VIEWS[n][0](s, d), _spec(n), m, k=K)), oracle.regions(_VIEWS[_name][1], _a, _b, _d, K))
for _name in ("city", "events", "embed", "customer", "docs"):
    _a, _b, _d = workloads.SETTINGS[_name]
    _add(f"striped_{_name}", lambda s, d, n=_name: _short(methods.search(_VIEWS[n][0](s, d), _spec(n), "striped", k=K)).withColumns({c: F.round(c, 6) for c in ("x_lo", "x_hi", "y_lo", "y_hi")}), oracle.regions(_VIEWS[_name][1], _a, _b, _d, K) if _name != "embed" else f"SELECT * REPLACE (round(x_lo, 6) AS x_lo, round(x_hi, 6) AS x_hi, round(y_lo, 6) AS y_lo, round(y_hi, 6) AS y_hi) FROM ({oracle.regions(oracle.EMBED, _a, _b, _d, K)})")
_add("brute_force_customer", lambda s, d: _short(methods.search(views.poi_customer(s, d), _spec("customer"), "brute_force", k=K)), oracle.regions(oracle.CUSTOMER, UA, UB, UD, K))
_add("udtf_windows", lambda s, d: sqlapi.windows_by_sql(views.poi_orders(s, d), OA, OB, OD), f"{oracle.groups(oracle.ORDERS, OA, OB)}, {oracle.passing(OD)} SELECT x_lo, x_hi, y_lo, y_hi, n_objects::INTEGER AS n_objects, n_categories::INTEGER AS n_categories FROM grp JOIN ok USING (x_lo, y_lo)")
_add("min_objects", lambda s, d: _short(methods.search(views.poi_orders(s, d), _spec("orders", min_objects=8), "striped", k=None)), oracle.regions(oracle.ORDERS, OA, OB, OD, None).replace("FROM scored ORDER", "FROM scored WHERE n_objects >= 8 ORDER"))
_add(
    "area_and_labels",
    lambda s, d: _short(methods.search(views.in_area(views.poi_orders(s, d), (200, 1800, 300, 2500), ["1-URGENT", "2-HIGH", "3-MEDIUM"]), _spec("orders"), "striped", k=K)),
    oracle.regions(f"SELECT * FROM ({oracle.ORDERS}) WHERE x BETWEEN 200 AND 1800 AND y BETWEEN 300 AND 2500 AND cat IN ('1-URGENT','2-HIGH','3-MEDIUM')", OA, OB, OD, K),
)


def topk_ties(spark: SparkSession, sf_dir: str) -> DataFrame:
    return methods.search(views.poi_orders(spark, sf_dir), _spec("orders"), "striped", k=5, with_ties=True).select("x_lo", "y_lo", "n_categories", "rank")


_add("topk_ties", topk_ties, f"{oracle.groups(oracle.ORDERS, OA, OB)}, {oracle.passing(OD)}, {oracle.scored()}, r AS (SELECT x_lo, y_lo, n_categories::INTEGER AS n_categories, (rank() OVER (ORDER BY n_categories DESC, spread))::INTEGER AS rank FROM scored) SELECT * FROM r WHERE rank <= 5")
_ALL_WINDOWS = f"""WITH {oracle.points(oracle.CUSTOMER)}, {oracle.neighbours(UA, UB)},
ex AS (SELECT DISTINCT i, e FROM (SELECT i, xi, unnest([xj::DOUBLE, xj - {float(UA)}]) AS e FROM nb) WHERE e BETWEEN xi - {UA} AND xi),
ey AS (SELECT DISTINCT i, e FROM (SELECT i, yi, unnest([yj::DOUBLE, yj - {float(UB)}]) AS e FROM nb) WHERE e BETWEEN yi - {UB} AND yi),
px AS (SELECT i, e FROM ex UNION ALL SELECT i, (e + nx) / 2 FROM (SELECT i, e, lead(e) OVER (PARTITION BY i ORDER BY e) AS nx FROM ex) WHERE nx IS NOT NULL),
py AS (SELECT i, e FROM ey UNION ALL SELECT i, (e + nx) / 2 FROM (SELECT i, e, lead(e) OVER (PARTITION BY i ORDER BY e) AS nx FROM ey) WHERE nx IS NOT NULL),
c AS (SELECT px.i, px.e AS l, py.e AS w, list(j ORDER BY j) AS ids FROM px JOIN py ON px.i = py.i JOIN nb ON nb.i = px.i AND nb.xj BETWEEN px.e AND px.e + {UA} AND nb.yj BETWEEN py.e AND py.e + {UB} GROUP BY ALL),
grp AS (SELECT row_number() OVER () AS x_lo, 0 AS y_lo, ids FROM (SELECT DISTINCT ids FROM c)), mem AS (SELECT g.x_lo, g.y_lo, p.id, p.x, p.y, p.cat FROM grp g, unnest(g.ids) u(id) JOIN poi p ON p.id = u.id), {oracle.passing(UD, "each", "fail")}
SELECT len(ids)::INTEGER AS n_objects, count(*) AS n_windows FROM grp JOIN ok USING (x_lo, y_lo) GROUP BY 1"""
_add("all_windows", lambda s, d: methods.exact_windows(views.poi_customer(s, d), SearchSpec(UA, UB, Closeness(UD, "each")), members=False).groupBy("n_objects").agg(F.count("*").alias("n_windows")), _ALL_WINDOWS)
_add("equal_methods", lambda s, d: _difference(s, d), "SELECT 'late' AS method, 0::BIGINT AS n_missing WHERE false")


def _difference(spark: SparkSession, sf_dir: str) -> DataFrame:
    """Groups that some method finds and another does not: none."""
    poi, spec = views.poi_orders(spark, sf_dir), _spec("orders")
    names, every = ("late_filter", "early_filter", "striped", "tiled", "kernel"), None
    for m in names:  # each method runs once
        one = methods.METHODS[m](poi, spec, members=False).withColumn("_m", F.lit(m))
        every = one if every is None else every.unionByName(one)
    met = every.groupBy([c for c in every.columns if c != "_m"]).agg(*(F.count_if(F.col("_m") == m).alias(m) for m in names))
    ways = [(m, one, other) for m in names[1:] for one, other in (("late_filter", m), (m, "late_filter"))]
    sums = met.agg(*(F.sum(F.greatest(F.col(one) - F.col(other), F.lit(0))).alias(f"_{k}") for k, (_, one, other) in enumerate(ways)))
    rows = F.array(*(F.struct(F.lit(m).alias("method"), F.col(f"_{k}").alias("n_missing")) for k, (m, _, _) in enumerate(ways)))
    return sums.select(F.explode(rows).alias("r")).select("r.method", "r.n_missing").where("n_missing > 0")


# Baselines.
_PLAIN = "x_lo, x_hi, y_lo, y_hi, n_objects::INTEGER AS n_objects, n_categories::INTEGER AS n_categories"
_add("max_enclosure", lambda s, d: methods.max_enclosure(views.poi_orders(s, d), OA, OB, K), f"{oracle.groups(oracle.ORDERS, OA, OB)} SELECT {_PLAIN} FROM grp ORDER BY grp.n_objects DESC, x_lo, y_lo LIMIT {K}")
_add("max_labels", lambda s, d: methods.max_labels(views.poi_orders(s, d), OA, OB, K), f"{oracle.groups(oracle.ORDERS, OA, OB)} SELECT {_PLAIN} FROM grp ORDER BY grp.n_categories DESC, x_lo, y_lo LIMIT {K}")
for _name in ("orders", "clustered", "city"):
    _a, _b, _d = workloads.SETTINGS[_name]
    _sql = f"{oracle.groups(_VIEWS[_name][1], _a, _b)}, {oracle.passing(_d).replace('ok AS', 'near AS')}, {oracle.passing(None)}, {oracle.scored()}, best AS (SELECT * FROM scored ORDER BY n_categories DESC, spread, x_lo, y_lo LIMIT 1) SELECT {_PLAIN}, round(spread, 6) AS spread, EXISTS (SELECT 1 FROM near m WHERE m.x_lo = best.x_lo AND m.y_lo = best.y_lo) AS meets_closeness FROM best"
    _best = lambda df: df.select("x_lo", "x_hi", "y_lo", "y_hi", "n_objects", "n_categories", F.round("spread", 6).alias("spread"), "meets_closeness")
    _add(f"free_best_{_name}", lambda s, d, n=_name, f=_best: f(methods.free_best(_VIEWS[n][0](s, d), _spec(n))), _sql)
_add("free_best_unpruned", lambda s, d, f=_best: f(methods.free_best(views.poi_orders(s, d), _spec("orders"), prune=False)), _SQL["free_best_orders"])
_add(
    "tile_bounds",
    lambda s, d: methods.tile_bounds(p := views.poi_city_clustered(s, d), CA, CB, methods.label_dim(p)).select("cx", "cy", F.col("bound").cast("long").alias("bound")),
    f"WITH p AS (SELECT floor(x/{CA})::BIGINT AS cx, floor(y/{CB})::BIGINT AS cy, cat FROM ({oracle.clustered()})) SELECT cx - u AS cx, cy - v AS cy, count(DISTINCT cat) AS bound FROM p, (VALUES (0),(1)) a1(u), (VALUES (0),(1)) a2(v) GROUP BY 1, 2",
)

# Measures.
_add(
    "gap_vs_free",
    lambda s, d: measures.gap(views.poi_orders(s, d), _spec("orders")).select("n_categories", F.round("spread", 6).alias("spread"), "free_categories", F.round("free_spread", 6).alias("free_spread"), (F.col("free_penalty") <= F.col("penalty")).alias("free_is_no_worse")),
    f"{oracle.groups(oracle.ORDERS, OA, OB)}, {oracle.passing(OD)}, {oracle.scored()}, dall AS (SELECT g.x_lo, g.y_lo, g.n_categories, coalesce(s, 0) / (SELECT count(DISTINCT cat) FROM poi) AS spread FROM grp g LEFT JOIN summed USING (x_lo, y_lo)), o AS (SELECT n_categories::INTEGER AS n_categories, round(spread, 6) AS spread FROM scored ORDER BY 1 DESC, 2 LIMIT 1), f AS (SELECT n_categories::INTEGER AS free_categories, round(spread, 6) AS free_spread FROM dall ORDER BY 1 DESC, 2 LIMIT 1) SELECT *, free_categories > n_categories OR (free_categories = n_categories AND free_spread <= spread) AS free_is_no_worse FROM o, f",
)
_add("quality", lambda s, d: measures.quality(methods.search(views.poi_orders(s, d), _spec("orders"), "striped", k=None)).select("n_categories", F.round("spread", 6).alias("spread")), f"{oracle.groups(oracle.ORDERS, OA, OB)}, {oracle.passing(OD)}, {oracle.scored()} SELECT n_categories::INTEGER AS n_categories, round(spread, 6) AS spread FROM scored ORDER BY 1 DESC, 2 LIMIT 1")
_add("n_regions", lambda s, d: measures.n_regions(views.poi_city_clustered(s, d), _spec("clustered")), f"{oracle.groups(oracle.clustered(), CA, CB)}, {oracle.passing(CD)} SELECT n_categories::INTEGER AS n_categories, count(*) AS n_regions FROM grp JOIN ok USING (x_lo, y_lo) GROUP BY 1")
_CLOSE = f"cp AS (SELECT least(p.x,q.x) AS xl, greatest(p.x,q.x) AS xh, least(p.y,q.y) AS yl, greatest(p.y,q.y) AS yh FROM ({oracle.ORDERS}) p JOIN ({oracle.ORDERS}) q ON p.cat = q.cat AND p.id < q.id AND q.x BETWEEN p.x - {OD} AND p.x + {OD} WHERE {oracle._D2} <= {OD * OD})"
_NEAR = f"WITH {_CLOSE} SELECT * FROM ({oracle.ORDERS}) p WHERE EXISTS (SELECT 1 FROM cp WHERE p.x BETWEEN xh - {OA} AND xl + {OA} AND p.y BETWEEN yh - {OB} AND yl + {OB})"


def _counter_sql(view: str, method: str) -> str:
    tested = "(SELECT count(*) FROM boxed)" if method == "late_filter" else f"(SELECT count(*) FROM (SELECT DISTINCT p.x_lo, p.y_lo FROM amem p JOIN amem q ON p.x_lo = q.x_lo AND p.y_lo = q.y_lo AND p.id < q.id AND p.cat = q.cat WHERE {oracle._D2} <= {OD * OD}))"
    stages = {"objects": "(SELECT count(*) FROM poi)", "neighbour_pairs": "(SELECT count(*) FROM nb)", "groups_formed": "(SELECT count(*) FROM boxed)", "maximality_tests": tested, "regions": "(SELECT count(*) FROM ok)"}
    return f"{oracle.groups(view, OA, OB)}, {oracle.passing(OD)} " + " UNION ALL ".join(f"SELECT '{method}' AS method, '{k}' AS stage, {v} AS n" for k, v in stages.items())


_add("counters_late", lambda s, d: measures.counters(views.poi_orders(s, d), _spec("orders"), "late_filter"), _counter_sql(oracle.ORDERS, "late_filter"))
_add("counters_early", lambda s, d: measures.counters(views.poi_orders(s, d), _spec("orders"), "early_filter"), _counter_sql(_NEAR, "early_filter"))
_STRIPED_SQL = f"""{oracle.groups(oracle.ORDERS, OA, OB)}, {oracle.passing(OD)}, {_CLOSE},
own AS (SELECT * FROM poi p WHERE EXISTS (SELECT 1 FROM cp WHERE p.x BETWEEN xh - {OA} AND xl AND p.y BETWEEN yh - {OB} AND yl + {OB})),
owner AS (SELECT x_lo, y_lo, min(y) AS y FROM amem WHERE x = x_lo GROUP BY x_lo, y_lo),
bands AS (SELECT unnest(range(floor((x-{OA})/{2 * OA})::BIGINT, floor((x+{OA})/{2 * OA})::BIGINT + 1)) AS stripe FROM poi)
""" + " UNION ALL ".join(
    f"SELECT 'striped' AS method, '{k}' AS stage, {v} AS n"
    for k, v in {
        "objects": "(SELECT count(*) FROM own)",
        "neighbour_pairs": f"(SELECT count(*) FROM (SELECT DISTINCT o.x, o.y, o.cat, q.x, q.y, q.cat FROM own o JOIN poi q ON q.x BETWEEN o.x AND o.x + {OA} AND q.y BETWEEN o.y - {OB} AND o.y + {OB}))",
        "groups_formed": "(SELECT count(*) FROM owner WHERE (x_lo, y) IN (SELECT (x, y) FROM own))",
        "maximality_tests": f"(SELECT count(*) FROM (SELECT DISTINCT p.x_lo, p.y_lo FROM amem p JOIN amem q ON p.x_lo = q.x_lo AND p.y_lo = q.y_lo AND p.id < q.id AND p.cat = q.cat WHERE {oracle._D2} <= {OD * OD}))",
        "regions": "(SELECT count(*) FROM ok)",
        "replicas": "(SELECT count(*) FROM bands)",
        "bands": "(SELECT count(DISTINCT stripe) FROM bands)",
    }.items()
)
_add("counters_striped", lambda s, d: measures.counters(views.poi_orders(s, d), _spec("orders"), "striped"), _STRIPED_SQL)
_add("stripe_replicas", lambda s, d: cells.replicate(views.poi_city(s, d), CA, 2 * CA).groupBy("stripe").agg(F.count("*").alias("n"), F.count_if("home").alias("n_home")), f"WITH p AS ({oracle.city()}), k AS (SELECT DISTINCT unnest([floor((x-{CA})/{2 * CA})::BIGINT, floor((x+{CA})/{2 * CA})::BIGINT]) AS stripe FROM p) SELECT stripe, count(*) AS n, count(*) FILTER (floor(x/{2 * CA}) = stripe) AS n_home FROM k JOIN p ON x + {CA} >= stripe*{2 * CA} AND x - {CA} < (stripe+1)*{2 * CA} GROUP BY stripe")

# Experiments on quality, each grid one plan.


SETS = ("city", "clustered", "orders", "events")


def _case(spark: SparkSession, sf_dir: str, name: str, setting: object, **how) -> tuple:
    return name, f"{setting}", _VIEWS[name][0](spark, sf_dir), workloads.spec_for(name, **how)


def quality_by_size(spark: SparkSession, sf_dir: str) -> DataFrame:
    return workloads.quality_grid(spark, sf_dir, [_case(spark, sf_dir, n, k, size=k) for n in SETS if n != "clustered" for k in workloads.MULTIPLES])


def quality_by_size_clustered(spark: SparkSession, sf_dir: str) -> DataFrame:
    return workloads.quality_grid(spark, sf_dir, [_case(spark, sf_dir, "clustered", k, size=k) for k in workloads.MULTIPLES])


def quality_by_labels(spark: SparkSession, sf_dir: str) -> DataFrame:
    made = {"city": views.poi_city, "clustered": views.poi_city_clustered}
    return workloads.quality_grid(spark, sf_dir, [(m, f"{n}", made[m](spark, sf_dir, n), workloads.spec_for(m)) for m in made for n in workloads.LABELS], shared=False)


def quality_by_delta(spark: SparkSession, sf_dir: str) -> DataFrame:
    cases = [_case(spark, sf_dir, n, k, divisor=k) for n in SETS for k in workloads.DIVISORS]
    return workloads.quality_grid(spark, sf_dir, cases + [(n, "diagonal", _VIEWS[n][0](spark, sf_dir), workloads.unruled(n)) for n in SETS])


def _grid_sql(cases: list[tuple[str, str, str, float, float, float | None]]) -> str:
    best = lambda v, a, b, delta: oracle.regions(v, a, b, delta, 1)
    return " UNION ALL ".join(
        f"SELECT '{n}' AS dataset, '{k}' AS setting, o.n_categories, o.spread, f.n_categories AS free_categories, f.spread AS free_spread FROM ({best(v, a, b, None)}) f LEFT JOIN ({best(v, a, b, delta)}) o ON true"
        for n, k, v, a, b, delta in cases
    )


def _sized(name: str, k: float) -> tuple[float, float, float]:
    return tuple(v * k for v in workloads.SETTINGS[name])


_add("quality_by_size", quality_by_size, _grid_sql([(n, str(k), _VIEWS[n][1], *_sized(n, k)) for n in SETS if n != "clustered" for k in workloads.MULTIPLES]))
#: Too much for the SQL form on whole tables from sf0.01 on (some 600 million rows); a test runs it on the smallest ones.
CLUSTERED_SIZES_SQL = _grid_sql([("clustered", str(k), oracle.clustered(), *_sized("clustered", k)) for k in workloads.MULTIPLES])
_add("quality_by_size_clustered", quality_by_size_clustered)
_add("quality_by_labels", quality_by_labels, _grid_sql([(m, str(n), t(n), CA, CB, CD) for m, t in (("city", oracle.city), ("clustered", oracle.clustered)) for n in workloads.LABELS]))
_add(
    "quality_by_delta",
    quality_by_delta,
    _grid_sql([(n, str(k), _VIEWS[n][1], *workloads.SETTINGS[n][:2], workloads.SETTINGS[n][0] / k) for n in SETS for k in workloads.DIVISORS] + [(n, "diagonal", _VIEWS[n][1], *workloads.SETTINGS[n][:2], None) for n in SETS]),
)


def unit_windows(spark: SparkSession, sf_dir: str) -> DataFrame:
    """Best region under the window that the unit rectangle gives, for every data set."""
    return workloads.quality_grid(spark, sf_dir, [(n, "unit", poi := _VIEWS[n][0](spark, sf_dir), workloads.unit_spec(poi, n)) for n in SETS])


_add("unit_windows", unit_windows)
_add("exists", lambda s, d: _exists(s, d), f"{oracle.groups(oracle.ORDERS, OA, OB)}, {oracle.passing(OD)} SELECT 'within' AS rule, (SELECT count(*) FROM ok) > 0 AS found UNION ALL SELECT 'coincident', (SELECT max(n) FROM (SELECT count(*) AS n FROM poi GROUP BY x, y, cat)) > 1")


def _exists(spark: SparkSession, sf_dir: str) -> DataFrame:
    poi = views.poi_orders(spark, sf_dir)
    rows = [(name, methods.exists(poi, SearchSpec(OA, OB, Closeness(delta)))) for name, delta in (("within", OD), ("coincident", 0))]
    return spark.createDataFrame(rows, "rule string, found boolean")


# Relational operators around a search.
_TOP = oracle.regions(oracle.ORDERS, OA, OB, OD, None)
_REGIONS = lambda s, d: methods.early_filter(views.poi_orders(s, d), _spec("orders"))
_add("region_members", lambda s, d: relational.region_members(_REGIONS(s, d)), f"{oracle.groups(oracle.ORDERS, OA, OB)}, {oracle.passing(OD)} SELECT x_lo, y_lo, id, x, y, cat FROM mem JOIN ok USING (x_lo, y_lo)")
_add("uncovered_objects", lambda s, d: relational.outside(p := views.poi_orders(s, d), methods.covered_places(p, _spec("orders"))), f"{oracle.groups(oracle.ORDERS, OA, OB)}, {oracle.passing(OD)} SELECT id, x, y, cat FROM poi WHERE id NOT IN (SELECT id FROM mem JOIN ok USING (x_lo, y_lo))")
_add("label_counts", lambda s, d: relational.label_counts(_REGIONS(s, d)).select("x_lo", "y_lo", F.explode("label_counts").alias("cat", "n")), f"{oracle.groups(oracle.ORDERS, OA, OB)}, {oracle.passing(OD)} SELECT x_lo, y_lo, cat, count(*)::INTEGER AS n FROM mem JOIN ok USING (x_lo, y_lo) GROUP BY ALL")
_add("nearest_other_label", lambda s, d: relational.nearest_other_label(views.poi_events(s, d), EA, EB), f"WITH poi AS ({oracle.EVENTS}), n AS (SELECT p.id, q.id AS nearest_id, {oracle._D2} AS d2, row_number() OVER (PARTITION BY p.id ORDER BY {oracle._D2}, q.id) AS r FROM poi p JOIN poi q ON p.cat <> q.cat AND q.x BETWEEN p.x - {EA} AND p.x + {EA} AND q.y BETWEEN p.y - {EB} AND p.y + {EB}) SELECT id, nearest_id, d2 FROM n WHERE r = 1")
_add("k_nearest", lambda s, d: relational.k_nearest(views.poi_events(s, d), EA, EB, 3), f"WITH poi AS ({oracle.EVENTS}), n AS (SELECT p.id, q.id AS id_r, {oracle._D2} AS d2, (row_number() OVER (PARTITION BY p.id ORDER BY {oracle._D2}, q.id))::INTEGER AS rank FROM poi p JOIN poi q ON p.id <> q.id AND q.x BETWEEN p.x - {EA} AND p.x + {EA} AND q.y BETWEEN p.y - {EB} AND p.y + {EB}) SELECT * FROM n WHERE rank <= 3")
_add("asof_previous_same_label", lambda s, d: relational.previous_same_label(views.load(s, d, "events")).select("event_id", relational.epoch("MICROSECOND", "previous_ts").alias("previous_us")), "SELECT event_id, (SELECT epoch_us(max(q.ts)) FROM events q WHERE q.event_type = p.event_type AND q.ts < p.ts) AS previous_us FROM events p")
_add("label_cube", lambda s, d: relational.label_cube(views.poi_events(s, d), 1440).select("cat", "tile", "n", F.col("level").cast("long").alias("level")), f"WITH p AS (SELECT cat, floor(x/1440)::BIGINT AS tile FROM ({oracle.EVENTS})) SELECT cat, tile, count(*) AS n, grouping_id(cat, tile)::BIGINT AS level FROM p GROUP BY CUBE (cat, tile)")
_add("density_rollup", lambda s, d: relational.density_rollup(views.poi_events(s, d), 1440, 5000), f"WITH p AS (SELECT cat, floor(x/1440)::BIGINT AS tx, floor(y/5000)::BIGINT AS ty FROM ({oracle.EVENTS})) SELECT tx, ty, count(*) AS n, count(DISTINCT cat) AS n_cat FROM p GROUP BY ROLLUP (tx, ty)")


def density_grouping_sets(spark: SparkSession, sf_dir: str) -> DataFrame:
    views.poi_events(spark, sf_dir).select("cat", cells.cell(F.col("x"), 1440).alias("tx")).createOrReplaceTempView("varietywin_tiles")
    return spark.sql("SELECT cat, tx, count(*) AS n FROM varietywin_tiles GROUP BY GROUPING SETS ((cat, tx), (cat), ()) HAVING count(*) > 10")


_add("density_grouping_sets", density_grouping_sets, f"WITH p AS (SELECT cat, floor(x/1440)::BIGINT AS tx FROM ({oracle.EVENTS})) SELECT cat, tx, count(*) AS n FROM p GROUP BY GROUPING SETS ((cat, tx), (cat), ()) HAVING count(*) > 10")
_add("density_pivot", lambda s, d: _pivot(s, d), "WITH p AS (SELECT cat, floor(x/1440)::BIGINT AS tx FROM (" + oracle.EVENTS + ")) SELECT tx, count(*) FILTER (cat = 'click') AS click, count(*) FILTER (cat = 'view') AS view, count(*) FILTER (cat = 'purchase') AS purchase FROM p GROUP BY tx")


def _pivot(spark: SparkSession, sf_dir: str) -> DataFrame:
    return relational.density_pivot(views.poi_events(spark, sf_dir), 1440, ["click", "view", "purchase"])


_add("range_frame_density", lambda s, d: relational.range_density(views.poi_events(s, d), EA).select("id", "in_strip"), f"WITH poi AS ({oracle.EVENTS}) SELECT id, count(*) OVER (PARTITION BY cat ORDER BY x RANGE BETWEEN {EA} PRECEDING AND CURRENT ROW) AS in_strip FROM poi")
_add("top_windows_per_band", lambda s, d: relational.top_per_group(methods.maximal_groups(views.poi_orders(s, d), OA, OB).withColumn("band", cells.cell(F.col("x_lo"), 2 * OA)), "band", [F.desc("n_categories"), F.desc("n_objects"), F.col("x_lo"), F.col("y_lo")], 2).select("band", "x_lo", "y_lo", "n_objects", "n_categories"), f"{oracle.groups(oracle.ORDERS, OA, OB)}, r AS (SELECT floor(x_lo/{2 * OA})::BIGINT AS band, x_lo, y_lo, n_objects::INTEGER AS n_objects, n_categories::INTEGER AS n_categories, row_number() OVER (PARTITION BY floor(x_lo/{2 * OA}) ORDER BY n_categories DESC, n_objects DESC, x_lo, y_lo) AS n FROM grp) SELECT band, x_lo, y_lo, n_objects, n_categories FROM r WHERE n <= 2")
_add("event_json_filter", lambda s, d: views.load(s, d, "events").withColumn("k", F.from_json("props", "k int")["k"]).where("k is not null and k < 50").groupBy("event_type").agg(F.count("*").alias("n"), F.sum("k").alias("sum_k")), "WITH e AS (SELECT event_type, json_extract(props, '$.k')::INTEGER AS k FROM events) SELECT event_type, count(*) AS n, sum(k)::BIGINT AS sum_k FROM e WHERE k IS NOT NULL AND k < 50 GROUP BY event_type")
_add("tumbling_tile_labels", lambda s, d: live.tile_labels(views.load(s, d, "events"), 5000, "1 day").withColumn("start", relational.epoch("SECOND", "start")), f"WITH e AS (SELECT *, floor(round(value*100)/5000)::BIGINT AS ty FROM events) SELECT epoch(time_bucket(INTERVAL 1 DAY, ts))::BIGINT AS start, ty, count(*) AS n, count(DISTINCT event_type)::INTEGER AS n_cat FROM e GROUP BY 1, 2")
_add("sliding_tile_labels", lambda s, d: live.tile_labels(views.load(s, d, "events"), 5000, "1 day", "6 hours").withColumn("start", relational.epoch("SECOND", "start")), "WITH e AS (SELECT *, floor(round(value*100)/5000)::BIGINT AS ty, epoch(time_bucket(INTERVAL 6 HOUR, ts))::BIGINT AS last FROM events) SELECT last - k*21600 AS start, ty, count(*) AS n, count(DISTINCT event_type)::INTEGER AS n_cat FROM e, range(4) r(k) GROUP BY 1, 2")
_add("session_tile_labels", lambda s, d: live.session_labels(views.load(s, d, "events"), "30 minutes").withColumn("start", relational.epoch("MICROSECOND", "start")), "WITH e AS (SELECT *, CASE WHEN ts - lag(ts) OVER w < INTERVAL 30 MINUTE THEN 0 ELSE 1 END AS fresh FROM events WINDOW w AS (PARTITION BY user_id ORDER BY ts)), g AS (SELECT *, sum(fresh) OVER (PARTITION BY user_id ORDER BY ts ROWS UNBOUNDED PRECEDING) AS s FROM e) SELECT user_id, epoch_us(min(ts)) AS start, count(*) AS n, count(DISTINCT event_type)::INTEGER AS n_cat FROM g GROUP BY user_id, s")
_add("set_ops_methods", lambda s, d: _set_ops(s, d), f"{oracle.groups(oracle.ORDERS, OA, OB)}, {oracle.passing(OD)} SELECT x_lo, y_lo FROM grp JOIN ok USING (x_lo, y_lo) WHERE n_objects > 6")


def _set_ops(spark: SparkSession, sf_dir: str) -> DataFrame:
    """Regions both methods find, less the small ones."""
    poi, spec = views.poi_orders(spark, sf_dir), _spec("orders")
    both = methods.striped(poi, spec, members=False).select("x_lo", "y_lo", "n_objects").intersect(methods.early_filter(poi, spec, members=False).select("x_lo", "y_lo", "n_objects"))
    return both.subtract(both.where("n_objects <= 6")).select("x_lo", "y_lo")


_add("geojson", lambda s, d: relational.geojson(methods.search(views.poi_orders(s, d), _spec("orders"), "striped", k=K), OA, OB))
_add("grouped_spread", lambda s, d: _grouped_spread(s, d), f"WITH poi AS (SELECT *, floor(x/200)::BIGINT AS band FROM ({oracle.ORDERS})), dist AS (SELECT p.band, p.cat AS m, q.cat AS n, min(sqrt({oracle._D2}::DOUBLE)) AS d FROM poi p JOIN poi q ON p.band = q.band AND p.cat < q.cat GROUP BY ALL) SELECT band, round(sum(d ORDER BY d), 6) AS spread FROM dist GROUP BY band")


def _grouped_spread(spark: SparkSession, sf_dir: str) -> DataFrame:
    banded = views.poi_orders(spark, sf_dir).select(cells.cell(F.col("x"), 200).alias("band"), "x", "y", "cat").distinct()  # copies are at no other distance
    return banded.groupBy("band").agg(sqlapi.spread_agg()("x", "y", "cat").alias("spread")).select("band", F.round("spread", 6).alias("spread"))


def _sql_functions(spark: SparkSession, sf_dir: str) -> DataFrame:
    sqlapi.register(spark)
    found = methods.search(views.poi_orders(spark, sf_dir), _spec("orders"), "early_filter", k=None)
    return found.select("x_lo", "y_lo", F.round(F.call_function("window_exponent", "n_categories", "spread"), 6).alias("exponent"))


_add("sql_functions", _sql_functions, f"SELECT x_lo, y_lo, exponent FROM ({_TOP})")
_add("synthetic_clusters", lambda s, d: views.clustered_keys(views.load(s, d, "orders").select(F.col("o_orderkey").alias("id")), 8000, 8000, 5, 40, 600).groupBy("cat").agg(F.count("*").alias("n"), F.sum("x").alias("sum_x"), F.sum("y").alias("sum_y")), f"WITH r AS (SELECT o_orderkey AS id FROM orders) SELECT (({oracle.mix('id*1000003 + 1', 5)}) % 5)::VARCHAR AS cat, count(*) AS n, sum({oracle.mix('(id % 40)', 12)} % 8000 + {oracle.mix('id*1000003 + 1', 3)} % 600)::BIGINT AS sum_x, sum({oracle.mix('(id % 40)', 78)} % 8000 + {oracle.mix('id*1000003 + 1', 9)} % 600)::BIGINT AS sum_y FROM r GROUP BY 1")


def queries() -> dict[str, Query]:
    return dict(_QUERIES)


def oracle_sql() -> dict[str, str]:
    return dict(_SQL)


def flagship(spark: SparkSession, sf_dir: str) -> DataFrame:
    """Banded search over orders."""
    return methods.search(views.poi_orders(spark, sf_dir), SearchSpec(60, 80, Closeness(12)), "striped", k=None)
