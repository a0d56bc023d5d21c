"""Contract queries: each method, variant, baseline, measure, workload and operator on the given tables, with its SQL."""

from __future__ import annotations

import uuid
from collections.abc import Callable

from pyspark.sql import Column, DataFrame, SparkSession, Window
from pyspark.sql import functions as F

from . import profile
from .functions.gains import KINDS, gain, register_sql
from .operators import baselines, drill, metrics, navigate, regions, scaling, topn, workload
from .operators.cube import Cube, proportions
from .operators.gain import candidates
from .operators.views import resolve, resolve_many, resolve_part
from .plans import relations, rewrite, router, sqltext
from .sources.tables import cube, read, ten_cells
from .spark import shared_dir
from .spec import ViewSpec
from .streaming import visits

Query = Callable[[SparkSession, str], DataFrame]
QUERIES: dict[str, Query] = {}
ORACLES: dict[str, str] = {}
V = ViewSpec.of


def _r(c: str | Column, digits: int = 6) -> Column:
    return F.round(F.col(c) if isinstance(c, str) else c, digits) + F.lit(0.0)


def rounded(df: DataFrame, *names: str, digits: int = 6) -> DataFrame:
    return df.withColumns({c: _r(c, digits) for c in names})


def query(sql: str | None = None) -> Callable[[Query], Query]:
    def take(f: Query) -> Query:
        QUERIES[f.__name__] = f
        if sql:
            ORACLES[f.__name__] = sql
        return f

    return take


# --- cubes as SQL ----------------------------------------------------------------------------------------------------

_STAR = "lineitem JOIN orders ON l_orderkey = o_orderkey JOIN part ON l_partkey = p_partkey JOIN customer ON o_custkey = c_custkey JOIN nation ON c_nationkey = n_nationkey JOIN region ON n_regionkey = r_regionkey"
_Q = "CAST(sum(CAST(l_quantity AS BIGINT)) AS BIGINT) AS actual"
CUBE_SQL = {
    "grocery_like": f"SELECT p_name, split_part(p_name, ' ', 2) AS noun, n_name, r_name, c_mktsegment AS segment, l_returnflag AS flag, CAST(year(o_orderdate) AS INTEGER) AS year, {_Q} FROM {_STAR} GROUP BY ALL",
    "big_sales": f"SELECT l_partkey, p_name, split_part(p_name, ' ', 2) AS noun, o_custkey, n_name, r_name, l_returnflag AS flag, CAST(year(o_orderdate) * 100 + month(o_orderdate) AS INTEGER) AS month, CAST(year(o_orderdate) * 10 + quarter(o_orderdate) AS INTEGER) AS quarter, CAST(year(o_orderdate) AS INTEGER) AS year, {_Q} FROM {_STAR} GROUP BY ALL",
    "brand_sales": f"SELECT p_brand AS brand, n_name, r_name, o_orderpriority AS priority, CAST(year(o_orderdate) AS INTEGER) AS year, {_Q} FROM {_STAR} GROUP BY ALL",
    "orders_mix": "SELECT c_mktsegment AS segment, n_name, r_name, o_orderpriority AS priority, o_orderstatus AS status, CAST(year(o_orderdate) AS INTEGER) AS year, count(*) AS actual FROM orders JOIN customer ON o_custkey = c_custkey JOIN nation ON c_nationkey = n_nationkey JOIN region ON n_regionkey = r_regionkey GROUP BY ALL",
    "docs_volume": "SELECT lang, source, CAST(floor(log2(n_chars)) AS INTEGER) AS len_bucket, CAST(sum(n_chars) AS BIGINT) AS actual FROM documents WHERE n_chars > 0 GROUP BY ALL",
    "chat_volume": "SELECT role, turn, CAST(least(12, floor(log2(length(text)))) AS INTEGER) AS len_bucket, CAST(sum(length(text)) AS BIGINT) AS actual FROM conversations WHERE length(text) > 0 GROUP BY ALL",
    "events_daily": "SELECT event_type, user_id, CAST(dayofyear(ts) AS INTEGER) AS day, CAST(weekofyear(ts) AS INTEGER) AS week, count(*) AS actual FROM events GROUP BY ALL",
    "events_hourly": "SELECT event_type, CAST(hour(ts) AS INTEGER) AS hour, CAST(dayofyear(ts) AS INTEGER) AS day, CAST(sum(CAST(round(value * 100) AS BIGINT)) AS BIGINT) AS actual FROM events GROUP BY ALL",
    "docs_quality": "SELECT coalesce(CAST(quality AS VARCHAR), '∅') AS quality, coalesce(CAST(toxic AS VARCHAR), '∅') AS toxic, coalesce(lang, '∅') AS lang, coalesce(source, '∅') AS source, count(*) AS actual FROM documents LEFT JOIN labels USING (doc_id) GROUP BY ALL",
    "pages_site": r"SELECT split_part(url, '://', 1) AS scheme, regexp_extract(url, '^[a-z]+://([^/:?#]+)', 1) AS host, array_to_string(string_split(regexp_extract(url, '^[a-z]+://([^/:?#]+)', 1), '.')[-2:], '.') AS suffix, regexp_extract(url, '^[a-z]+://[^/]+/([^/?#]*)', 1) AS path, count(*) AS actual FROM pages GROUP BY ALL",
    "vec_peaks": "SELECT CAST(label AS VARCHAR) AS label, CAST(list_position(embedding, list_max(embedding)) AS INTEGER) AS peak, count(*) AS actual FROM embeddings GROUP BY ALL",
    "bench_len": "SELECT CAST(floor(log2(length(text))) AS INTEGER) AS len_bucket, count(*) AS actual FROM benchmark WHERE length(text) > 0 GROUP BY ALL",
}


def _cube_query(name: str) -> None:
    def run(spark: SparkSession, sf_dir: str) -> DataFrame:
        return cube(spark, sf_dir, name).base

    run.__name__ = f"base_cube_{name}"
    query(CUBE_SQL[name])(run)


for _name in CUBE_SQL:
    _cube_query(_name)


def c(name: str) -> str:
    return f"({CUBE_SQL[name]})"


# --- views -----------------------------------------------------------------------------------------------------------


def _view_query(key: str, view: ViewSpec, name: str = "grocery_like") -> None:
    def run(spark: SparkSession, sf_dir: str) -> DataFrame:
        return resolve(cube(spark, sf_dir, name), view)

    run.__name__ = key
    keys = "".join(f"{x}, " for x in view.shown)
    query(f"SELECT {keys}CAST(sum(actual) AS BIGINT) AS target, count(*) AS n_cells FROM {c(name)} WHERE {sqltext.where(view)}" + (" GROUP BY ALL" if view.shown else ""))(run)


for _key, _view in {"view_total": V(), "view_1d": V("segment"), "view_2d": V("segment", "r_name"), "view_pinned_1d": V("n_name", flag="R"), "view_pinned_2d": V("noun", "r_name", year=1997), "view_level_pin": V("n_name", r_name="ASIA")}.items():
    _view_query(_key, _view)


@query(f"SELECT 0 AS view_id, NULL AS segment, NULL AS flag, CAST(sum(actual) AS BIGINT) AS target, count(*) AS n_cells FROM {c('grocery_like')} UNION ALL SELECT 1, segment, NULL, CAST(sum(actual) AS BIGINT), count(*) FROM {c('grocery_like')} GROUP BY ALL UNION ALL SELECT 2, segment, flag, CAST(sum(actual) AS BIGINT), count(*) FROM {c('grocery_like')} GROUP BY ALL")
def views_in_one_scan(spark: SparkSession, sf_dir: str) -> DataFrame:
    return resolve_many(cube(spark, sf_dir, "grocery_like"), [V(), V("segment"), V("segment", "flag")])


@query(f"WITH k AS {c('docs_volume')} SELECT len_bucket >= 12 AS long, count(*) AS n_cells, round(sum(actual) * 1.0 / count(*), 4) + 0.0 AS expected FROM k GROUP BY ALL")
def custom_constraint(spark: SparkSession, sf_dir: str) -> DataFrame:
    """A sum of the user's own, fitted beside the total: both sides end at their means."""
    own = cube(spark, sf_dir, "docs_volume")
    store = scaling.fit_cells(own, [ViewSpec.own("len_bucket >= 12", ("len_bucket",))], 1e-12).store
    return store.groupBy((F.col("len_bucket") >= 12).alias("long")).agg(F.count("*").alias("n_cells"), _r(F.avg("expected"), 4).alias("expected"))


@query(f"WITH k AS {c('docs_volume')}, n AS (SELECT count(*) AS n, CAST(sum(actual) AS DOUBLE) AS t, count(*) FILTER (lang = 'en') AS m FROM k) SELECT lang, round(count(*) * CASE WHEN lang = 'en' THEN 0.5 * max(t) / max(m) ELSE 0.5 * max(t) / (max(n) - max(m)) END, 2) + 0.0 AS expected FROM k, n GROUP BY lang")
def custom_target(spark: SparkSession, sf_dir: str) -> DataFrame:
    """A target that the user sets: English is held to be half of everything; fitted on regions by the distributed solver."""
    own = cube(spark, sf_dir, "docs_volume")
    views = [ViewSpec.own("lang = 'en'", ("lang",), own.total / 2)]
    store = scaling.fit_regions(regions.of_views(own, views).rows, views, 1e-10, solver="distributed").store
    return store.groupBy("lang").agg(_r(F.sum(F.col("expected") * F.col("n_cells")), 2).alias("expected"))


@query(f"""WITH k AS {c('docs_volume')}, m AS (SELECT *, sum(actual) OVER () * 1.0 / count(*) OVER () AS mean, sum(actual) OVER (PARTITION BY lang) * 1.0 / count(*) OVER (PARTITION BY lang) AS by_lang,
sum(actual) OVER (PARTITION BY lang, source) * 1.0 / count(*) OVER (PARTITION BY lang, source) AS by_both FROM k), e AS (SELECT *, mean * pow(by_lang / mean, 0.25) * (by_both / by_lang) AS e FROM m)
SELECT lang, source, round(sum(e) * (SELECT sum(actual) / sum(e) FROM e), 3) + 0.0 AS expected FROM e GROUP BY ALL""")
def faded_view(spark: SparkSession, sf_dir: str) -> DataFrame:
    """The languages were seen two half lives ago, languages by sources just now: each keeps its own share of its factors."""
    own = cube(spark, sf_dir, "docs_volume")
    model = profile.Profile("docs", 1, [V("lang"), V("lang", "source")]).fade({V("lang"): 2.0}, 1.0).model(own, 1e-9)
    return model.store.groupBy("lang", "source").agg(_r(F.sum(F.col("expected") * F.col("n_cells")), 3).alias("expected"))


@query(f"SELECT lang, source, len_bucket, round(actual * 1.0 / (SELECT sum(actual) FROM {c('docs_volume')}), 9) + 0.0 AS share FROM {c('docs_volume')}")
def cube_proportions(spark: SparkSession, sf_dir: str) -> DataFrame:
    return proportions(cube(spark, sf_dir, "docs_volume")).select("lang", "source", "len_bucket", _r("share", 9).alias("share"))


# --- expectations ----------------------------------------------------------------------------------------------------


@query(f"SELECT segment, flag, count(*) AS n_cells, round((SELECT sum(actual) * 1.0 / count(*) FROM {c('grocery_like')}), 6) + 0.0 AS expected FROM {c('grocery_like')} GROUP BY ALL")
def expected_total_only(spark: SparkSession, sf_dir: str) -> DataFrame:
    return scaling.closed_form(cube(spark, sf_dir, "grocery_like"), []).groupBy("segment", "flag").agg(F.count("*").alias("n_cells"), _r(F.max("expected")).alias("expected"))


@query(f"SELECT lang, source, len_bucket, round(sum(actual) OVER (PARTITION BY lang) * 1.0 / count(*) OVER (PARTITION BY lang), 6) + 0.0 AS expected FROM {c('docs_volume')}")
def expected_one_view(spark: SparkSession, sf_dir: str) -> DataFrame:
    return scaling.closed_form(cube(spark, sf_dir, "docs_volume"), [V("lang")]).select("lang", "source", "len_bucket", _r("expected").alias("expected"))


@query(f"SELECT lang, source, len_bucket, round(sum(actual) OVER w * 1.0 / count(*) OVER w, 6) + 0.0 AS expected FROM {c('docs_volume')} WINDOW w AS (PARTITION BY lang, source)")
def expected_nested_views(spark: SparkSession, sf_dir: str) -> DataFrame:
    own = cube(spark, sf_dir, "docs_volume")
    return scaling.sweep(scaling.start(own), [V(), V("lang"), V("lang", "source")], 1).select("lang", "source", "len_bucket", _r("expected").alias("expected"))


@query(f"""WITH k AS {c('chat_volume')}, l AS (SELECT DISTINCT role FROM k), s AS (SELECT DISTINCT turn FROM k), b AS (SELECT DISTINCT len_bucket FROM k),
d AS (SELECT l.role, s.turn, b.len_bucket, coalesce(k.actual, 0) AS actual FROM l, s, b LEFT JOIN k ON k.role = l.role AND k.turn = s.turn AND k.len_bucket = b.len_bucket)
SELECT role, turn, len_bucket, round((sum(actual) OVER (PARTITION BY role) * 1.0 / count(*) OVER (PARTITION BY role)) * (sum(actual) OVER (PARTITION BY turn) * 1.0 / count(*) OVER (PARTITION BY turn)) / (sum(actual) OVER () * 1.0 / count(*) OVER ()), 4) + 0.0 AS expected FROM d""")
def expected_two_views_dense(spark: SparkSession, sf_dir: str) -> DataFrame:
    own = cube(spark, sf_dir, "chat_volume", support="dense")
    return scaling.closed_form(own, [V("role"), V("turn")]).select("role", "turn", "len_bucket", _r("expected", 4).alias("expected"))


#: The ten cells of the worked example: shares of the quantity sold by bands of five pieces a line.
_TEN_SQL = "WITH m AS (SELECT CAST(ceil(l_quantity / 5) AS INTEGER) AS cell, sum(CAST(l_quantity AS BIGINT)) AS q FROM lineitem WHERE l_quantity > 0 AND l_quantity <= 50 GROUP BY ALL), f AS (SELECT CAST(sum(q) AS DOUBLE) AS t, sum(q) FILTER (cell <= 5) / sum(q) AS a, sum(q) FILTER (cell IN (3, 7)) / sum(q) AS p, sum(q) FILTER (cell BETWEEN 3 AND 7) / sum(q) AS r FROM m)"


def _ten(spark: SparkSession, sf_dir: str, facts: list[list[int]]) -> DataFrame:
    """The worked example on bands of quantity: facts as sets of cells, fitted by the single-task system to the share each set has."""
    import numpy as np

    from .operators.system import Fact, System

    share = np.zeros(10)
    for r in ten_cells(spark, sf_dir).base.collect():
        share[r.cell - 1] = r.actual
    share /= share.sum()
    own = System(np.ones(10), share, np.full(10, 0.1))
    for cells in facts:
        rows = np.array(cells) - 1
        own.add([Fact(rows, float(share[rows].sum()), float(len(rows)))])
    own.fit(1e-13, 2000)
    return spark.createDataFrame([(i + 1, round(float(x), 8)) for i, x in enumerate(own.expected)], "cell int, expected double")


_ALL, _HALF = list(range(1, 11)), [1, 2, 3, 4, 5]


@query(_TEN_SQL + " SELECT CAST(range AS INTEGER) AS cell, round(0.1::DOUBLE, 8) AS expected FROM range(1, 11), f WHERE t > 0")
def fit_ten_cell_1(spark: SparkSession, sf_dir: str) -> DataFrame:
    return _ten(spark, sf_dir, [_ALL])


@query(_TEN_SQL + " SELECT CAST(range AS INTEGER) AS cell, round(CASE WHEN range <= 5 THEN a / 5 ELSE (1 - a) / 5 END::DOUBLE, 8) AS expected FROM range(1, 11), f")
def fit_ten_cell_2(spark: SparkSession, sf_dir: str) -> DataFrame:
    return _ten(spark, sf_dir, [_ALL, _HALF])


@query(_TEN_SQL + " SELECT CAST(range AS INTEGER) AS cell, round(CASE WHEN range = 3 THEN a * p WHEN range = 7 THEN (1 - a) * p WHEN range <= 5 THEN a * (1 - p) / 4 ELSE (1 - a) * (1 - p) / 4 END::DOUBLE, 8) AS expected FROM range(1, 11), f")
def fit_ten_cell_3_pair(spark: SparkSession, sf_dir: str) -> DataFrame:
    return _ten(spark, sf_dir, [_ALL, _HALF, [3, 7]])


@query(_TEN_SQL + ", q AS (SELECT a, r, (4 + 5 * (a + r) - sqrt((4 + 5 * (a + r)) ** 2 - 180 * a * r)) / 10 AS x FROM f) SELECT CAST(range AS INTEGER) AS cell, round(CASE WHEN range <= 2 THEN (a - x) / 2 WHEN range <= 5 THEN x / 3 WHEN range <= 7 THEN (r - x) / 2 ELSE (1 - a - r + x) / 3 END::DOUBLE, 8) AS expected FROM range(1, 11), q")
def fit_ten_cell_3_range(spark: SparkSession, sf_dir: str) -> DataFrame:
    return _ten(spark, sf_dir, [_ALL, _HALF, [3, 4, 5, 6, 7]])


K5 = [V("lang"), V("source"), V("len_bucket")]
_LEVELS = ("lang", "source", "len_bucket")
_K5_SQL = sqltext.fit(CUBE_SQL["docs_volume"], _LEVELS, K5, 5, "SELECT lang, source, len_bucket, round(expected, 4) + 0.0 AS expected FROM {last}")


def _k5(df: DataFrame) -> DataFrame:
    return df.select(*_LEVELS, _r("expected", 4).alias("expected"))


@query(_K5_SQL)
def fit_detailed_k5(spark: SparkSession, sf_dir: str) -> DataFrame:
    return _k5(scaling.fit_detailed(cube(spark, sf_dir, "docs_volume"), K5, sweeps=5).store)


@query(_K5_SQL)
def fit_regions_k5(spark: SparkSession, sf_dir: str) -> DataFrame:
    own = cube(spark, sf_dir, "docs_volume")
    return _k5(scaling.fit_regions(regions.of_views(own, K5).rows, K5, sweeps=5, solver="distributed").store)


@query(_K5_SQL)
def fit_single_task_k5(spark: SparkSession, sf_dir: str) -> DataFrame:
    own = cube(spark, sf_dir, "docs_volume")
    return _k5(scaling.fit_regions(regions.of_views(own, K5).rows, K5, sweeps=5, solver="single_task").store)


_NESTED = [V("lang"), V("source", lang="en"), V("len_bucket", lang="en", source="src1")]
_NESTED_KEYS = "lang, CASE WHEN lang = 'en' THEN source END, CASE WHEN lang = 'en' AND source = 'src1' THEN len_bucket END"


def _nested(spark: SparkSession, sf_dir: str, solver: str) -> DataFrame:
    own = cube(spark, sf_dir, "docs_volume")
    model = scaling.fit_pruned(scaling.start(own), rewrite.parts(_NESTED), solver=solver)
    return _k5(model.store)


_NESTED_SQL = f"SELECT lang, source, len_bucket, round(avg(actual) OVER (PARTITION BY {_NESTED_KEYS}), 4) + 0.0 AS expected FROM {c('docs_volume')}"


@query(_NESTED_SQL)
def fit_pruned_nested(spark: SparkSession, sf_dir: str) -> DataFrame:
    return _nested(spark, sf_dir, "distributed")


@query(_NESTED_SQL)
def fit_pruned_nested_in_task(spark: SparkSession, sf_dir: str) -> DataFrame:
    return _nested(spark, sf_dir, "single_task")


@query(f"""WITH k AS {c('docs_volume')} SELECT 0 AS part, lang AS member, CAST(sum(actual) AS BIGINT) AS target, count(*) AS n_cells FROM k WHERE lang IS DISTINCT FROM 'en' GROUP BY lang
 UNION ALL SELECT 1, source, CAST(sum(actual) AS BIGINT), count(*) FROM k WHERE lang = 'en' AND source IS DISTINCT FROM 'src1' GROUP BY source
 UNION ALL SELECT 2, CAST(len_bucket AS VARCHAR), CAST(sum(actual) AS BIGINT), count(*) FROM k WHERE lang = 'en' AND source = 'src1' GROUP BY len_bucket""")
def rewritten_parts(spark: SparkSession, sf_dir: str) -> DataFrame:
    own, out = cube(spark, sf_dir, "docs_volume"), None
    for i, p in enumerate(rewrite.parts(_NESTED)):
        sums = resolve_part(own, p.view, p.without).select(F.lit(i).alias("part"), F.col(p.view.shown[0]).cast("string").alias("member"), "target", "n_cells")
        out = sums if out is None else out.unionByName(sums)
    return out


@query(_K5_SQL)
def fit_factored_k5(spark: SparkSession, sf_dir: str) -> DataFrame:
    own = cube(spark, sf_dir, "docs_volume")
    return _k5(scaling.attach_expected(own, scaling.fit_factored(own, K5, 5)))


def _parallel_sql(sweeps: int) -> str:
    """Each sweep moves a region by the mean of the log ratios of the total, its role and its turn."""
    ratio = lambda over: f"pow(sum(a) OVER ({over}) / sum(n * e) OVER ({over}), 1.0 / 3)"
    move = " * ".join(ratio(over) for over in ("", "PARTITION BY role", "PARTITION BY turn"))
    steps = ["s0 AS (SELECT role, turn, count(*) AS n, CAST(sum(actual) AS DOUBLE) AS a, (SELECT sum(actual) * 1.0 / count(*) FROM k) AS e FROM k GROUP BY ALL)"]
    steps += [f"s{i + 1} AS (SELECT role, turn, n, a, e * {move} AS e FROM s{i})" for i in range(sweeps)]
    return f"WITH k AS {c('chat_volume')}, {', '.join(steps)} SELECT role, turn, n AS n_cells, round(e, 3) + 0.0 AS expected FROM s{sweeps}"


@query(_parallel_sql(12))
def fit_parallel_baseline(spark: SparkSession, sf_dir: str) -> DataFrame:
    own = cube(spark, sf_dir, "chat_volume")
    done = scaling.fit_parallel(regions.of_views(own, [V("role"), V("turn")]).rows, [V("role"), V("turn")], 12)
    return done.store.select("role", "turn", "n_cells", _r("expected", 3).alias("expected"))


@query(f"""WITH k AS {c('brand_sales')}, p AS (SELECT *, CAST(lag(actual) OVER (PARTITION BY brand, n_name, priority ORDER BY year) AS DOUBLE) AS prior FROM k),
f AS (SELECT avg(prior) AS mean, sum(actual) / (sum(prior) + (count(*) - count(prior)) * avg(prior)) AS scale FROM p), s0 AS (SELECT p.*, coalesce(prior, mean) * scale AS expected FROM p, f),
s1 AS (SELECT *, expected * (sum(actual) OVER () / sum(expected) OVER ()) AS e1 FROM s0), s2 AS (SELECT *, e1 * (sum(actual) OVER (PARTITION BY year) / sum(e1) OVER (PARTITION BY year)) AS e2 FROM s1)
SELECT brand, year, round(sum(e2), 3) + 0.0 AS expected FROM s2 GROUP BY ALL""")
def fit_prior_carry(spark: SparkSession, sf_dir: str) -> DataFrame:
    own = cube(spark, sf_dir, "brand_sales")
    store = scaling.fit_detailed(own, [V("year")], prior=("carry", "year"), sweeps=1).store
    return store.groupBy("brand", "year").agg(_r(F.sum("expected"), 3).alias("expected"))


@query(f"SELECT brand, priority, count(*) AS n_cells, CAST(sum(actual) AS DOUBLE) AS actual FROM {c('brand_sales')} GROUP BY ALL")
def regions_after_two_views(spark: SparkSession, sf_dir: str) -> DataFrame:
    own = cube(spark, sf_dir, "brand_sales")
    store = regions.refine(own, regions.refine(own, regions.init(own), V("brand")), V("priority"))
    return store.rows.select("brand", "priority", "n_cells", "actual")


_B = "(SELECT min(brand) FROM part_brands)"


@query(f"""WITH k AS {c('brand_sales')} SELECT CASE WHEN r_name = 'ASIA' THEN brand ELSE brand END AS brand, CASE WHEN r_name = 'ASIA' THEN year END AS year, r_name = 'ASIA' AS inside, count(*) AS n_cells, CAST(sum(actual) AS DOUBLE) AS actual FROM k GROUP BY ALL""")
def regions_after_split(spark: SparkSession, sf_dir: str) -> DataFrame:
    own = cube(spark, sf_dir, "brand_sales")
    store = regions.refine(own, regions.refine(own, regions.init(own), V("brand")), V("year", r_name="ASIA"))
    within = [s.number for s in store.strata if s.within]
    return store.rows.select("brand", "year", F.col("stratum").isin(within).alias("inside"), "n_cells", "actual")


@query(f"SELECT CAST(count(*) AS BIGINT) AS n_regions FROM (SELECT DISTINCT brand, r_name = 'ASIA', CASE WHEN r_name = 'ASIA' THEN year END FROM {c('brand_sales')})")
def regions_by_signature(spark: SparkSession, sf_dir: str) -> DataFrame:
    return regions.signature(cube(spark, sf_dir, "brand_sales"), [V("brand"), V("year", r_name="ASIA")]).agg(F.count("*").alias("n_regions"))


@query(f"""WITH k AS {c('grocery_like')} SELECT segment, CAST(sum(CASE WHEN segment = 'BUILDING' AND flag = 'R' THEN 0 ELSE actual END) AS BIGINT) AS target, CAST(sum(CASE WHEN segment = 'BUILDING' AND flag = 'R' THEN 0 ELSE 1 END) AS BIGINT) AS n_cells, segment = 'BUILDING' AS dirty, false AS dropped FROM k GROUP BY ALL""")
def rewrite_targets(spark: SparkSession, sf_dir: str) -> DataFrame:
    return rewrite.subtract_covered(cube(spark, sf_dir, "grocery_like"), V("segment"), V("n_name", segment="BUILDING", flag="R"))


@query(f"""WITH k AS {c('grocery_like')} SELECT CAST(0 AS BIGINT) AS target, CAST(0 AS BIGINT) AS n_cells, true AS dirty, true AS dropped""")
def rewrite_dropped(spark: SparkSession, sf_dir: str) -> DataFrame:
    return rewrite.subtract_covered(cube(spark, sf_dir, "grocery_like"), V(flag="R", segment="BUILDING"), V("n_name", segment="BUILDING", flag="R"))


_INF = f"""WITH k AS {c('docs_volume')}, pairs AS (
 SELECT '0|' || lang AS i, '1|' || source AS k, count(*) AS n FROM k GROUP BY ALL UNION ALL SELECT '1|' || source, '0|' || lang, count(*) FROM k GROUP BY ALL),
sizes AS (SELECT '0|' || lang AS k, count(*) AS m FROM k GROUP BY ALL UNION ALL SELECT '1|' || source, count(*) FROM k GROUP BY ALL)"""


def _influence(spark: SparkSession, sf_dir: str) -> DataFrame:
    own = cube(spark, sf_dir, "docs_volume")
    rows = own.base.withColumns({"n_cells": F.lit(1), "cell": F.concat_ws("|", *_LEVELS)})
    return relations.influence(relations.incidence(rows, [V("lang"), V("source")], "cell"), "cell")


@query(_INF + " SELECT i, k, round(n * 1.0 / m, 6) + 0.0 AS influence FROM pairs JOIN sizes USING (k)")
def influence_pairs(spark: SparkSession, sf_dir: str) -> DataFrame:
    return rounded(_influence(spark, sf_dir), "influence")


@query(_INF + " SELECT k, round(sum(n * 1.0 / m * 0.5), 6) + 0.0 AS estimate FROM pairs JOIN sizes USING (k) GROUP BY k")
def estimated_change(spark: SparkSession, sf_dir: str) -> DataFrame:
    pairs = _influence(spark, sf_dir)
    return rounded(relations.estimate(pairs, pairs.select("i").distinct().withColumn("delta", F.lit(0.5))), "estimate")


#: The view that an event of each type asks for.
_ASKED = {"view": V("event_type"), "click": V("event_type", "day"), "error": V("user_id"), "signup": V("user_id", "week"), "purchase": V("event_type", "user_id")}


@query("""WITH last AS (SELECT user_id, event_type, row_number() OVER (PARTITION BY user_id ORDER BY ts, event_id) AS place FROM
  (SELECT * FROM events WHERE event_type IN ('view', 'click', 'error', 'signup', 'purchase') QUALIFY row_number() OVER (PARTITION BY user_id, event_type ORDER BY ts DESC, event_id DESC) = 1)),
shown(event_type, name) AS (VALUES ('view', 'event_type'), ('click', 'event_type*day'), ('error', 'user_id'), ('signup', 'user_id*week'), ('purchase', 'event_type*user_id')),
finer(event_type, fine) AS (VALUES ('view', 'click'), ('view', 'purchase'), ('error', 'signup'), ('error', 'purchase'))
SELECT name AS kept, count(*) AS n_users FROM last l JOIN shown USING (event_type)
WHERE NOT EXISTS (SELECT 1 FROM finer f JOIN last m ON m.event_type = f.fine WHERE f.event_type = l.event_type AND m.user_id IS NOT DISTINCT FROM l.user_id AND m.place > l.place) GROUP BY ALL""")
def queue_dedupe(spark: SparkSession, sf_dir: str) -> DataFrame:
    """How many users' queues, one view an event in order of time, keep each view. Queues of equal order are thinned out once."""

    @F.udf(returnType="array<string>")
    def thinned(kinds: list[str]) -> list[str]:
        return ["*".join(v.shown) for v in relations.redundant([_ASKED[k] for k in kinds])]

    # a later repeat always takes an earlier one out, so that the last event of each type is enough
    last = read(spark, sf_dir, "events").where(F.col("event_type").isin(*_ASKED)).groupBy("user_id", "event_type").agg(F.max(F.struct("ts", "event_id")).alias("at"))
    queues = last.groupBy("user_id").agg(F.array_sort(F.collect_list(F.struct("at", "event_type")))["event_type"].alias("queue")).groupBy("queue").agg(F.count("*").alias("n"))
    return queues.select(F.explode(thinned("queue")).alias("kept"), "n").groupBy("kept").agg(F.sum("n").alias("n_users"))


# --- gains -----------------------------------------------------------------------------------------------------------

_LOG = "CASE WHEN a > 0 AND e > 0 THEN a * ln(a / e) ELSE 0 END"
_GAIN_SQL = {"literal": _LOG, "two_sided": f"{_LOG} - a + e", "absolute": f"abs({_LOG})", "renormalised": f"{_LOG} + CASE WHEN t - a > 0 AND t - e > 0 THEN (t - a) * ln((t - a) / (t - e)) ELSE 0 END"}


def _margin(level: str, name: str = "docs_volume") -> str:
    return f"(SELECT {level}, CAST(sum(actual) AS DOUBLE) AS a, count(*) * (SELECT sum(actual) * 1.0 / count(*) FROM {c(name)}) AS e, CAST((SELECT sum(actual) FROM {c(name)}) AS DOUBLE) AS t FROM {c(name)} GROUP BY ALL)"


def _gain_query(kind: str) -> None:
    def run(spark: SparkSession, sf_dir: str) -> DataFrame:
        own = cube(spark, sf_dir, "docs_volume")
        return candidates(scaling.start(own), own.spec, [("lang",)], kind).select("lang", _r("gain", 3).alias("gain"))

    run.__name__ = f"gain_{kind}_1d"
    query(f"SELECT lang, round({_GAIN_SQL[kind]}, 3) + 0.0 AS gain FROM {_margin('lang')}")(run)


for _kind in KINDS:
    _gain_query(_kind)

_CAND = f"""WITH k AS {c('docs_volume')}, m AS (SELECT sum(actual) * 1.0 / count(*) AS mean FROM k),
cand AS (SELECT lang, source, len_bucket, grouping(lang) AS gl, grouping(source) AS gs, grouping(len_bucket) AS gb, CAST(sum(actual) AS DOUBLE) AS a, count(*) AS n FROM k GROUP BY CUBE (lang, source, len_bucket)),
g AS (SELECT concat_ws('*', CASE WHEN gl = 0 THEN 'lang' END, CASE WHEN gs = 0 THEN 'source' END, CASE WHEN gb = 0 THEN 'len_bucket' END) AS grouping, lang, source, len_bucket, a AS actual, n * mean AS expected, n AS n_cells, CASE WHEN a > 0 THEN a * ln(a / (n * mean)) ELSE 0 END - a + n * mean AS gain FROM cand, m)"""


@query(_CAND + " SELECT grouping, lang, source, len_bucket, actual, round(expected, 3) + 0.0 AS expected, n_cells, round(gain, 3) + 0.0 AS gain FROM g")
def gain_all_levels(spark: SparkSession, sf_dir: str) -> DataFrame:
    own = cube(spark, sf_dir, "docs_volume")
    return rounded(candidates(scaling.start(own), own.spec), "expected", "gain", digits=3)


@query(f"SELECT segment, round(CASE WHEN a > 0 THEN a * ln(a / e) ELSE 0 END - a + e, 3) + 0.0 AS gain FROM {_margin('segment', 'grocery_like')}")
def gain_sql_function(spark: SparkSession, sf_dir: str) -> DataFrame:
    register_sql(spark)
    own = cube(spark, sf_dir, "grocery_like")
    sums = scaling.start(own).groupBy("segment").agg(F.sum("actual").alias("a"), F.sum("expected").alias("e"))
    return sums.select("segment", F.round(F.expr("gain_two_sided(a, e)"), 3).alias("gain"))


@query(_CAND + " SELECT grouping, lang, source, len_bucket, round(gain, 3) + 0.0 AS gain FROM g ORDER BY g.gain DESC, grouping LIMIT 1")
def best_one(spark: SparkSession, sf_dir: str) -> DataFrame:
    own = cube(spark, sf_dir, "docs_volume")
    return topn.best(scaling.start(own), own.spec).select("grouping", "lang", "source", "len_bucket", _r("gain", 3).alias("gain"))


def _sequential_sql(name: str, levels: tuple[str, ...], texts: tuple[str, ...], n: int) -> str:
    """The best sum of all level combinations, its cells rescaled, and so on: one block a step."""
    keys, steps, answers = ", ".join(levels), [], []
    names = ", ".join(f"CASE WHEN g >> {len(levels) - 1 - j} & 1 = 0 THEN '{x}' END" for j, x in enumerate(levels))
    for i in range(n):
        same = " AND ".join(f"(b.g >> {len(levels) - 1 - j} & 1 = 1 OR b.{x} IS NOT DISTINCT FROM s.{x})" for j, x in enumerate(levels))
        steps.append(f"c{i} AS (SELECT {keys}, grouping({keys}) AS g, sum(actual) AS a, sum(e) AS e FROM s{i} GROUP BY CUBE ({keys}))")
        steps.append(f"b{i} AS (SELECT * FROM c{i} ORDER BY round(CASE WHEN a > 0 THEN a * ln(a / e) ELSE 0 END - a + e, 6) DESC, concat_ws('*', {names}), {keys} LIMIT 1)")
        steps.append(f"s{i + 1} AS (SELECT s.* EXCLUDE (e), s.e * CASE WHEN {same} THEN b.a / b.e ELSE 1 END AS e FROM s{i} s, b{i} b)")
        pins = ", ".join(f"""CASE WHEN g >> {len(levels) - 1 - levels.index(x)} & 1 = 0 THEN '["{x}", ' || """ + (f"'\"' || {x} || '\"'" if x in texts else f"CAST({x} AS VARCHAR)") + " || ']' END" for x in sorted(levels))
        answers.append(f"""SELECT {i} AS step, '{{"shown": [], "pins": [' || concat_ws(', ', {pins}) || ']}}' AS view FROM b{i}""")
    return f"WITH k AS {c(name)}, s0 AS (SELECT {keys}, actual, sum(actual) OVER () * 1.0 / count(*) OVER () AS e FROM k), {', '.join(steps)} " + " UNION ALL ".join(answers)


@query(_sequential_sql("chat_volume", ("role", "turn", "len_bucket"), ("role",), 3))
def best_sequential_3(spark: SparkSession, sf_dir: str) -> DataFrame:
    own = cube(spark, sf_dir, "chat_volume")
    rows = [(i, v.to_json()) for i, v in enumerate(topn.sequential(own, [], 3, refit="one_step"))]
    return spark.createDataFrame(rows, "step int, view string")


@query()
def one_pass_top5(spark: SparkSession, sf_dir: str) -> DataFrame:
    own = cube(spark, sf_dir, "docs_volume")
    return rounded(topn.one_pass(scaling.start(own), own.spec, 5), "expected", "gain", digits=3)


@query()
def one_pass_given_view(spark: SparkSession, sf_dir: str) -> DataFrame:
    own = cube(spark, sf_dir, "grocery_like")
    return rounded(topn.one_pass(scaling.start(own), own.spec, 10, ["r_name", "n_name", "segment", "year"], within=V(flag="R")), "expected", "gain", digits=3)


@query()
def one_pass_best_order(spark: SparkSession, sf_dir: str) -> DataFrame:
    own = cube(spark, sf_dir, "chat_volume")
    return rounded(topn.best_of(scaling.start(own), own.spec, 5, [("role", "turn", "len_bucket"), ("len_bucket", "role", "turn")]), "expected", "gain", digits=3)


def _rank_sql(name: str, levels: dict[str, str]) -> str:
    parts = " UNION ALL ".join(f"SELECT '{d}' AS dimension, '{x}' AS level, round(sum(CASE WHEN a > 0 THEN a * ln(a / e) ELSE 0 END - a + e), 2) + 0.0 AS gain, count(*) AS n_members FROM {_margin(x, name)}" for x, d in levels.items())
    return parts


@query(_rank_sql("docs_volume", {"lang": "lang", "source": "source", "len_bucket": "len_bucket"}))
def rank_paths(spark: SparkSession, sf_dir: str) -> DataFrame:
    own = cube(spark, sf_dir, "docs_volume")
    return rounded(drill.rank_paths(scaling.start(own), own.spec), "gain", digits=2)


@query(_rank_sql("brand_sales", {"brand": "brand", "n_name": "n_name", "r_name": "n_name", "priority": "priority", "year": "year"}))
def newcomer_paths(spark: SparkSession, sf_dir: str) -> DataFrame:
    own = cube(spark, sf_dir, "brand_sales")
    return rounded(drill.rank_paths(scaling.start(own), own.spec), "gain", digits=2)


@query(f"SELECT source, a AS actual, round(CASE WHEN a > 0 THEN a * ln(a / e) ELSE 0 END - a + e, 3) + 0.0 AS gain FROM {_margin('source')} ORDER BY CASE WHEN a > 0 THEN a * ln(a / e) ELSE 0 END - a + e DESC, source LIMIT 5")
def best_in_view(spark: SparkSession, sf_dir: str) -> DataFrame:
    own = cube(spark, sf_dir, "docs_volume")
    return drill.best_in_view(scaling.start(own), V("source"), 5).select("source", "actual", _r("gain", 3).alias("gain"))


@query()
def summarise_dim(spark: SparkSession, sf_dir: str) -> DataFrame:
    own = cube(spark, sf_dir, "brand_sales")
    return rounded(drill.summarise(scaling.start(own), own.spec, "n_name", 8), "actual", "expected", "gain", digits=3)


@query(f"SELECT source, round(CAST(sum(actual) AS DOUBLE) / count(*), 4) + 0.0 AS actual, round((SELECT sum(actual) * 1.0 / count(*) FROM {c('docs_volume')}), 4) + 0.0 AS expected, count(*) AS n_cells FROM {c('docs_volume')} GROUP BY ALL")
def summarise_everything(spark: SparkSession, sf_dir: str) -> DataFrame:
    """With as many rows as members every member is told, as a mean over its cells."""
    own = cube(spark, sf_dir, "docs_volume")
    store = scaling.start(own)
    return store.groupBy("source").agg(_r(F.avg("actual"), 4).alias("actual"), _r(F.avg("expected"), 4).alias("expected"), F.count("*").alias("n_cells"))


_INFORMED = f"""WITH k AS {c('brand_sales')}, e AS (SELECT *, CASE WHEN year <= 1999 THEN CAST(actual AS DOUBLE) ELSE sum(actual) OVER (PARTITION BY year) * 1.0 / count(*) OVER (PARTITION BY year) END AS expected FROM k)
SELECT brand, n_name, priority, year, CAST(actual AS DOUBLE) AS actual, round(expected, 4) + 0.0 AS expected, round(CASE WHEN actual > 0 THEN actual * ln(actual / expected) ELSE 0 END - actual + expected, 4) + 0.0 AS gain FROM e
ORDER BY CASE WHEN actual > 0 THEN actual * ln(actual / expected) ELSE 0 END - actual + expected DESC, brand, n_name, r_name, priority, year LIMIT 10"""


@query(_INFORMED)
def top_cells_informed_user(spark: SparkSession, sf_dir: str) -> DataFrame:
    """All detail of 1995 to 1999 is known, and the totals of the years after; their sums are disjoint, so one application each fits them."""
    own = cube(spark, sf_dir, "brand_sales")
    views = workload.informed(own, "year", [1995, 1996, 1997, 1998, 1999], [2000, 2001])
    store = scaling.sweep(scaling.start(own), [ViewSpec(own.spec.finest, ()).__class__(("brand", "n_name", "priority"), v.pins) if v.shown else v for v in views], 1)
    return topn.cells(store, own.spec, 10).select("brand", "n_name", "priority", "year", "actual", _r("expected", 4).alias("expected"), _r("gain", 4).alias("gain"))


# --- measures --------------------------------------------------------------------------------------------------------

_NOW = f"""WITH k AS {c('docs_volume')}, e AS (SELECT *, sum(actual) OVER (PARTITION BY len_bucket) * 1.0 / count(*) OVER (PARTITION BY len_bucket) AS expected, sum(actual) OVER () * 1.0 AS t, sum(actual) OVER () * 1.0 / count(*) OVER () AS mean FROM k)"""


def _now(spark: SparkSession, sf_dir: str) -> tuple[Cube, DataFrame]:
    own = cube(spark, sf_dir, "docs_volume")
    return own, scaling.closed_form(own, [V("len_bucket")])


@query(_NOW + " SELECT round(-sum(expected / t * ln(expected / t)), 6) + 0.0 AS entropy FROM e")
def entropy_now(spark: SparkSession, sf_dir: str) -> DataFrame:
    return metrics.summary(_now(spark, sf_dir)[1]).select(_r("entropy").alias("entropy"))


@query(_NOW + " SELECT round(sum(actual / t * ln(actual / expected)), 6) + 0.0 AS divergence FROM e")
def kl_now(spark: SparkSession, sf_dir: str) -> DataFrame:
    return metrics.summary(_now(spark, sf_dir)[1]).select(_r("divergence").alias("divergence"))


@query(_NOW + " SELECT round(sum((actual - expected) * (actual - expected)) / sum(CAST(actual AS DOUBLE) * actual), 6) + 0.0 AS square_error FROM e")
def rse_now(spark: SparkSession, sf_dir: str) -> DataFrame:
    return metrics.summary(_now(spark, sf_dir)[1]).select(_r("square_error").alias("square_error"))


@query(_NOW + " SELECT round(1 - sum(actual / t * ln(actual / expected)) / sum(actual / t * ln(actual / mean)), 6) + 0.0 AS captured FROM e")
def captured_share(spark: SparkSession, sf_dir: str) -> DataFrame:
    own, now = _now(spark, sf_dir)
    first = metrics.summary(scaling.start(own)).select(F.col("divergence").alias("d0"))
    return metrics.summary(now).crossJoin(first).select(_r(1 - F.col("divergence") / F.col("d0")).alias("captured"))


@query(_NOW + " SELECT round(sum(actual * ln(actual / expected) - actual + expected), 3) + 0.0 AS divergence FROM e")
def generalised_divergence(spark: SparkSession, sf_dir: str) -> DataFrame:
    return rounded(metrics.generalised_divergence(_now(spark, sf_dir)[1]), "divergence", digits=3)


@query(f"SELECT round(max(abs(e - s) / s), 6) + 0.0 AS residual FROM (SELECT sum(actual) * 1.0 AS s, count(*) * (SELECT sum(actual) * 1.0 / count(*) FROM {c('docs_volume')}) AS e FROM {c('docs_volume')} GROUP BY lang)")
def residual_now(spark: SparkSession, sf_dir: str) -> DataFrame:
    own = cube(spark, sf_dir, "docs_volume")
    return spark.createDataFrame([(round(scaling.residual(scaling.start(own), [V("lang")]), 6) + 0.0,)], "residual double")


@query(f"SELECT round((SELECT count(*) FROM (SELECT DISTINCT brand, priority FROM {c('brand_sales')})) * 1.0 / count(*), 6) + 0.0 AS stored, round((SELECT count(DISTINCT brand) + count(DISTINCT priority) FROM {c('brand_sales')}) * 1.0 / count(*), 6) + 0.0 AS shown FROM {c('brand_sales')}")
def storage_and_shown(spark: SparkSession, sf_dir: str) -> DataFrame:
    own = cube(spark, sf_dir, "brand_sales")
    views = [V("brand"), V("priority")]
    n = regions.of_views(own, views).rows.agg(F.count("*").alias("r"))
    k = own.base.agg(F.countDistinct("brand").alias("a"), F.countDistinct("priority").alias("b"), F.count("*").alias("n"))
    return n.crossJoin(k).select(_r(F.col("r") / F.col("n")).alias("stored"), _r((F.col("a") + F.col("b")) / F.col("n")).alias("shown"))


# --- workloads and baselines -----------------------------------------------------------------------------------------


def _curve(spark: SparkSession, sf_dir: str, name: str, method: str, n: int = 25) -> DataFrame:
    out = spark.createDataFrame(baselines.quality(cube(spark, sf_dir, name), n, method))
    return rounded(metrics.transfer_rate(out), "square_error", "divergence", "rate")


@query()
def error_curve_guided(spark: SparkSession, sf_dir: str) -> DataFrame:
    return _curve(spark, sf_dir, "docs_volume", "guided")


@query()
def error_curve_walk(spark: SparkSession, sf_dir: str) -> DataFrame:
    return _curve(spark, sf_dir, "docs_volume", "walk")


@query()
def error_curve_random(spark: SparkSession, sf_dir: str) -> DataFrame:
    return _curve(spark, sf_dir, "docs_volume", "random")


def _steps(spark: SparkSession, rows: list[baselines.Outcome]) -> DataFrame:
    return spark.createDataFrame([(o.method, o.step, o.n_constraints, o.entries_stored, o.sweeps, o.applications, o.entries, o.skipped, float(o.residual)) for o in rows], "method string, step int, n_constraints int, entries_stored int, sweeps int, applications int, entries long, skipped int, residual double")


def _propagation(method: str, name: str = "brand_sales") -> None:
    def run(spark: SparkSession, sf_dir: str) -> DataFrame:
        own = cube(spark, sf_dir, name)
        return _steps(spark, baselines.propagate(own, workload.walk(own, 8, seed=1), method))

    run.__name__ = f"propagation_{method}" + ("" if name == "brand_sales" else f"_{name}")
    query()(run)


for _method in baselines.METHODS:
    _propagation(_method)
for _method, _name in (("regions", "grocery_like"), ("ordered", "grocery_like"), ("regions", "orders_mix"), ("ordered", "orders_mix")):
    _propagation(_method, _name)


@query()
def propagation_engine_ordered(spark: SparkSession, sf_dir: str) -> DataFrame:
    own = cube(spark, sf_dir, "docs_volume")
    return _steps(spark, baselines.through_engine(own, workload.walk(own, 4, seed=1)))


@query()
def propagation_engine_regions(spark: SparkSession, sf_dir: str) -> DataFrame:
    own = cube(spark, sf_dir, "docs_volume")
    return _steps(spark, baselines.through_engine(own, workload.walk(own, 4, seed=1), ordered=False))


@query()
def answers_by_constraints(spark: SparkSession, sf_dir: str) -> DataFrame:
    rows = baselines.answer_times(cube(spark, sf_dir, "docs_volume"), 6)
    return spark.createDataFrame([(x["cube"], x["step"], x["n_constraints"], x["answers"]) for x in rows], "cube string, step int, n_constraints long, answers int")


@query()
def walk_views_visited(spark: SparkSession, sf_dir: str) -> DataFrame:
    own = cube(spark, sf_dir, "grocery_like")
    return spark.createDataFrame([(i, v.to_json()) for i, v in enumerate(workload.walk(own, 12, 2))], "step int, view string")


@query()
def timed_walk(spark: SparkSession, sf_dir: str) -> DataFrame:
    own = cube(spark, sf_dir, "grocery_like")
    return spark.createDataFrame([(x["step"], x["view"].to_json(), x["n_cells"], round(x["at"], 3), x["query"]) for x in workload.timed_walk(own, 12, 2)], "step int, view string, n_cells long, at double, query boolean")


@query(_CAND + " SELECT grouping, lang, source, len_bucket, CAST(actual AS BIGINT) AS actual FROM g ORDER BY md5('1|' || grouping || '|' || coalesce(lang, '∅') || '|' || coalesce(source, '∅') || '|' || coalesce(CAST(len_bucket AS VARCHAR), '∅')) LIMIT 10")
def random_sums(spark: SparkSession, sf_dir: str) -> DataFrame:
    own = cube(spark, sf_dir, "docs_volume")
    return workload.random_sums(scaling.start(own), own.spec, 10).select("grouping", "lang", "source", "len_bucket", "actual")


@query()
def autopilot_steps(spark: SparkSession, sf_dir: str) -> DataFrame:
    steps = drill.autopilot(cube(spark, sf_dir, "chat_volume"), 3)
    return spark.createDataFrame([(s["step"], s["view"].to_json(), round(float(s["gain"]), 3), round(float(s["captured"]), 6)) for s in steps], "step int, view string, gain double, captured double")


@query()
def planted_found(spark: SparkSession, sf_dir: str) -> DataFrame:
    own = workload.plant(cube(spark, sf_dir, "grocery_like"), {"r_name": "ASIA", "segment": "BUILDING"}, 5)
    return rounded(topn.one_pass(scaling.start(own), own.spec, 3, ["r_name", "segment", "flag"]), "expected", "gain", digits=3)


@query(f"SELECT n_name, flag, CAST(sum(actual) AS BIGINT) AS target, count(*) AS n_cells FROM {c('grocery_like')} WHERE n_name = (SELECT min(n_name) FROM nation) GROUP BY ALL")
def persona_manager(spark: SparkSession, sf_dir: str) -> DataFrame:
    own = cube(spark, sf_dir, "grocery_like")
    first = read(spark, sf_dir, "nation").agg(F.min("n_name").alias("n")).first().n
    view = workload.persona(own, "manager", n_name=first)[0]
    return resolve(own, ViewSpec(("n_name", "flag"), view.pins))


# --- profiles and streams --------------------------------------------------------------------------------------------

_DWELL = "SELECT user_id, event_id, CAST(epoch(lead(ts) OVER w) - epoch(ts) AS BIGINT) AS dwell_s, event_type = 'purchase' AS marked FROM events WINDOW w AS (PARTITION BY user_id ORDER BY ts, event_id)"


@query(f"SELECT user_id, count(*) AS looks, CAST(sum(CASE WHEN marked OR coalesce(CAST(dwell_s >= 600 AS BOOLEAN), false) THEN 1 ELSE 0 END) AS BIGINT) AS visited FROM (SELECT user_id, event_id, epoch(date_trunc('second', lead(ts) OVER w)) - epoch(date_trunc('second', ts)) AS dwell_s, event_type = 'purchase' AS marked FROM events WINDOW w AS (PARTITION BY user_id ORDER BY ts, event_id)) GROUP BY ALL")
def dwell_profile(spark: SparkSession, sf_dir: str) -> DataFrame:
    d = profile.dwell(read(spark, sf_dir, "events"))
    return d.groupBy("user_id").agg(F.count("*").alias("looks"), F.sum(F.col("visited").cast("long")).alias("visited"))


@query("WITH g AS (SELECT user_id, ts, CASE WHEN ts - lag(ts) OVER w < INTERVAL 6 HOUR THEN 0 ELSE 1 END AS fresh FROM events WINDOW w AS (PARTITION BY user_id ORDER BY ts, event_id)), s AS (SELECT user_id, ts, sum(fresh) OVER (PARTITION BY user_id ORDER BY ts ROWS UNBOUNDED PRECEDING) AS k FROM g) SELECT user_id, count(*) AS n, min(ts) AS began FROM s GROUP BY user_id, k")
def dwell_sessions(spark: SparkSession, sf_dir: str) -> DataFrame:
    e = read(spark, sf_dir, "events")
    return e.groupBy("user_id", F.session_window(F.col("ts").cast("timestamp"), "6 hours")).agg(F.count("*").alias("n"), F.min("ts").alias("began")).select("user_id", "n", "began")


@query("SELECT v.event_id, count(*) AS version FROM events v JOIN events m ON m.user_id = v.user_id AND m.event_type = 'purchase' AND m.ts <= v.ts WHERE v.event_type = 'click' GROUP BY ALL UNION ALL SELECT event_id, NULL FROM events v WHERE event_type = 'click' AND NOT EXISTS (SELECT 1 FROM events m WHERE m.user_id = v.user_id AND m.event_type = 'purchase' AND m.ts <= v.ts)")
def as_of_version(spark: SparkSession, sf_dir: str) -> DataFrame:
    e = read(spark, sf_dir, "events")
    number = F.row_number().over(Window.partitionBy("user_id").orderBy("ts", "event_id"))
    versions = e.where("event_type = 'purchase'").select("user_id", "ts", number.alias("version"))
    return visits.as_of(e.where("event_type = 'click'").select("user_id", "ts", "event_id"), versions).select("event_id", "version")


def _streamed(spark: SparkSession, df: DataFrame) -> DataFrame:
    """What the stream appends, as a table in the shared folder: no answer passes through the driver, and no state lies on a heap."""
    provider, at = "spark.sql.streaming.stateStore.providerClass", f"{shared_dir(spark)}/stream-{uuid.uuid4().hex}"
    before = spark.conf.get(provider, None)
    spark.conf.set(provider, "org.apache.spark.sql.execution.streaming.state.RocksDBStateStoreProvider")
    try:
        q = df.writeStream.outputMode("append").format("parquet").option("checkpointLocation", f"{at}/state").trigger(availableNow=True).start(f"{at}/rows")
    finally:
        spark.conf.set(provider, before) if before else spark.conf.unset(provider)
    q.awaitTermination()
    return spark.read.schema(df.schema).parquet(f"{at}/rows")


@query("WITH m AS (SELECT max(ts) - INTERVAL 1 HOUR AS mark FROM events) SELECT date_trunc('day', ts) AS day, event_type, count(*) AS n FROM events, m WHERE date_trunc('day', ts) + INTERVAL 1 DAY <= mark GROUP BY ALL")
def stream_daily_visits(spark: SparkSession, sf_dir: str) -> DataFrame:
    out = _streamed(spark, visits.daily(visits.source(spark, sf_dir)))
    return out.select(F.to_timestamp_ntz(F.date_format("window.start", "yyyy-MM-dd HH:mm:ss")).alias("day"), "event_type", "n")


# --- navigation and single operators -----------------------------------------------------------------------------------

G = "grocery_like"


@query(f"SELECT n_name, CAST(sum(actual) AS BIGINT) AS target, count(*) AS n_cells FROM {c(G)} WHERE r_name = 'EUROPE' GROUP BY ALL")
def nav_drill(spark: SparkSession, sf_dir: str) -> DataFrame:
    own = cube(spark, sf_dir, G)
    return resolve(own, navigate.drill(own, V("r_name"), "r_name", "EUROPE"))


@query(f"SELECT r_name, CAST(sum(actual) AS BIGINT) AS target, count(*) AS n_cells FROM {c(G)} GROUP BY ALL")
def nav_rollup(spark: SparkSession, sf_dir: str) -> DataFrame:
    own = cube(spark, sf_dir, G)
    return resolve(own, navigate.roll(own, V("n_name"), "n_name"))


@query(f'SELECT segment, CAST(sum(actual) FILTER (flag = \'A\') AS BIGINT) AS "A", CAST(sum(actual) FILTER (flag = \'N\') AS BIGINT) AS "N", CAST(sum(actual) FILTER (flag = \'R\') AS BIGINT) AS "R" FROM {c(G)} GROUP BY ALL')
def nav_pivot(spark: SparkSession, sf_dir: str) -> DataFrame:
    return navigate.pivot(cube(spark, sf_dir, G), "segment", "flag", ["A", "N", "R"])


@query(f"SELECT noun, CAST(sum(actual) AS BIGINT) AS target, count(*) AS n_cells FROM {c(G)} WHERE segment = 'BUILDING' AND year = 1996 GROUP BY ALL")
def nav_slice(spark: SparkSession, sf_dir: str) -> DataFrame:
    own = cube(spark, sf_dir, G)
    return resolve(own, navigate.select(V("noun"), segment="BUILDING", year=1996))


@query(f"SELECT segment, flag, CAST(sum(actual) AS BIGINT) AS actual, CAST(grouping(segment, flag) AS BIGINT) AS level FROM {c(G)} GROUP BY CUBE (segment, flag)")
def cube_all_levels(spark: SparkSession, sf_dir: str) -> DataFrame:
    return navigate.all_levels(cube(spark, sf_dir, G), ["segment", "flag"])


@query(f"SELECT year, quarter, month, CAST(sum(actual) AS BIGINT) AS actual, CAST(grouping(year, quarter, month) AS BIGINT) AS level FROM {c('big_sales')} GROUP BY ROLLUP (year, quarter, month)")
def rollup_time(spark: SparkSession, sf_dir: str) -> DataFrame:
    return navigate.rollup(cube(spark, sf_dir, "big_sales"), ["year", "quarter", "month"])


@query(sqltext.fit(CUBE_SQL["brand_sales"], ("brand", "n_name", "priority", "year"), [V("year")], 1, "SELECT year, round(sum(expected), 4) + 0.0 AS expected, CAST(count(*) AS BIGINT) AS n FROM {last} GROUP BY year"))
def sql_update_step(spark: SparkSession, sf_dir: str) -> DataFrame:
    """The step as SQL text in the engine itself."""
    own = cube(spark, sf_dir, "brand_sales")
    levels = ("brand", "n_name", "priority", "year")
    scaling.start(own).createOrReplaceTempView("expected_cube")
    one = spark.sql(sqltext.update_step(V(), "expected_cube", levels))
    one.createOrReplaceTempView("expected_cube_1")
    two = spark.sql(sqltext.update_step(V("year"), "expected_cube_1", levels))
    return two.groupBy("year").agg(_r(F.sum("expected"), 4).alias("expected"), F.count("*").alias("n"))


@query(f"SELECT r_name, CAST(sum(actual) AS BIGINT) AS target, count(*) AS n_cells FROM {c(G)} WHERE flag = 'R' GROUP BY ALL")
def route_from_cuboid(spark: SparkSession, sf_dir: str) -> DataFrame:
    own = cube(spark, sf_dir, G)
    catalogue = [router.build(own, ("r_name", "flag"), 15), router.build(own, ("n_name", "r_name", "flag", "segment"), 375)]
    return router.answer(own, V("r_name", flag="R"), catalogue)


@query("SELECT o_orderpriority, count(*) AS n FROM orders WHERE EXISTS (SELECT 1 FROM lineitem WHERE l_orderkey = o_orderkey AND l_returnflag = 'R') GROUP BY ALL")
def join_semi(spark: SparkSession, sf_dir: str) -> DataFrame:
    li = read(spark, sf_dir, "lineitem").where("l_returnflag = 'R'")
    o = read(spark, sf_dir, "orders")
    return o.join(li, o.o_orderkey == li.l_orderkey, "left_semi").groupBy("o_orderpriority").agg(F.count("*").alias("n"))


@query("SELECT count(*) AS n FROM customer WHERE NOT EXISTS (SELECT 1 FROM orders WHERE o_custkey = c_custkey)")
def join_anti(spark: SparkSession, sf_dir: str) -> DataFrame:
    o = read(spark, sf_dir, "orders")
    k = read(spark, sf_dir, "customer")
    return k.join(o, k.c_custkey == o.o_custkey, "left_anti").agg(F.count("*").alias("n"))


@query("SELECT b.low, count(*) AS n FROM documents JOIN (SELECT CAST(1 << range AS BIGINT) AS low, CAST(1 << (range + 1) AS BIGINT) AS high FROM range(0, 20)) b ON n_chars >= b.low AND n_chars < b.high GROUP BY ALL")
def join_range_buckets(spark: SparkSession, sf_dir: str) -> DataFrame:
    """An interval join with an equality in front: the bucket number of a length is computed, so no pairs are tried."""
    b = spark.range(0, 20).select(F.col("id").cast("int").alias("k"), F.expr("shiftleft(1L, cast(id as int))").alias("low"), F.expr("shiftleft(1L, cast(id as int) + 1)").alias("high"))
    d = read(spark, sf_dir, "documents").where("n_chars > 0").withColumn("k", F.floor(F.log2("n_chars")).cast("int"))
    return d.join(F.broadcast(b), "k").where("n_chars >= low and n_chars < high").groupBy("low").agg(F.count("*").alias("n"))


@query("SELECT coalesce(d.source, '∅') AS source, count(l.doc_id) AS labelled, count(*) AS n FROM documents d FULL JOIN labels l USING (doc_id) GROUP BY ALL")
def join_full_outer(spark: SparkSession, sf_dir: str) -> DataFrame:
    d, lab = read(spark, sf_dir, "documents"), read(spark, sf_dir, "labels").select(F.col("doc_id").alias("l_id"))
    return d.join(lab, d.doc_id == lab.l_id, "full").groupBy(F.coalesce("source", F.lit("∅")).alias("source")).agg(F.count("l_id").alias("labelled"), F.count("*").alias("n"))


@query(f"SELECT segment, year, CAST(sum(actual) AS BIGINT) AS actual, rank() OVER (PARTITION BY segment ORDER BY sum(actual) DESC) AS place, CAST(sum(sum(actual)) OVER (PARTITION BY segment ORDER BY year) AS BIGINT) AS running, round(sum(actual) * 1.0 / sum(sum(actual)) OVER (PARTITION BY segment), 6) + 0.0 AS share FROM {c(G)} GROUP BY segment, year")
def window_shares(spark: SparkSession, sf_dir: str) -> DataFrame:
    sums = navigate.aggregate(cube(spark, sf_dir, G), ["segment", "year"]).drop("n_cells")
    w = Window.partitionBy("segment")
    return sums.select("segment", "year", "actual", F.rank().over(w.orderBy(F.desc("actual"))).alias("place"), F.sum("actual").over(w.orderBy("year")).alias("running"), _r(F.col("actual") / F.sum("actual").over(w)).alias("share"))


@query("(SELECT DISTINCT source, lang FROM documents) EXCEPT (SELECT DISTINCT source, lang FROM documents JOIN labels USING (doc_id))")
def set_unlabelled(spark: SparkSession, sf_dir: str) -> DataFrame:
    d, lab = read(spark, sf_dir, "documents"), read(spark, sf_dir, "labels")
    return d.select("source", "lang").distinct().exceptAll(d.join(lab, "doc_id").select("source", "lang").distinct())


@query("SELECT CAST(json_extract(props, '$.k') AS INTEGER) % 10 AS k, count(*) AS n FROM events GROUP BY ALL")
def json_props(spark: SparkSession, sf_dir: str) -> DataFrame:
    k = F.get_json_object("props", "$.k").cast("int") % 10
    return read(spark, sf_dir, "events").groupBy(k.alias("k")).agg(F.count("*").alias("n"))


@query("SELECT l_returnflag AS flag, count(DISTINCT l_partkey) AS parts, min(l_quantity) AS low, max(l_quantity) AS high, round(stddev_samp(l_quantity), 6) + 0.0 AS spread, count(*) FILTER (l_discount > 0.05) AS cheap FROM lineitem GROUP BY ALL")
def aggregate_mix(spark: SparkSession, sf_dir: str) -> DataFrame:
    return read(spark, sf_dir, "lineitem").groupBy(F.col("l_returnflag").alias("flag")).agg(F.countDistinct("l_partkey").alias("parts"), F.min("l_quantity").alias("low"), F.max("l_quantity").alias("high"), _r(F.stddev_samp("l_quantity")).alias("spread"), F.count_if(F.col("l_discount") > 0.05).alias("cheap"))


# --- further operators -------------------------------------------------------------------------------------------------


@query("SELECT l_returnflag AS flag, quantile_disc(l_quantity, 0.5) AS middle, mode(l_linestatus) AS status, round(corr(l_quantity, l_extendedprice), 5) + 0.0 AS together, round(var_pop(l_discount), 8) + 0.0 AS spread, bool_or(l_tax > 0.07) AS taxed, max_by(l_orderkey, l_extendedprice) AS dearest FROM lineitem GROUP BY ALL")
def aggregate_statistics(spark: SparkSession, sf_dir: str) -> DataFrame:
    li = read(spark, sf_dir, "lineitem")
    middle = F.percentile_disc if hasattr(F, "percentile_disc") else None
    m = middle("l_quantity", 0.5) if middle else F.expr("percentile_disc(0.5) WITHIN GROUP (ORDER BY l_quantity)")
    # equal prices: the row with the smallest key
    dearest = F.when(F.col("l_orderkey").isNotNull() & F.col("l_extendedprice").isNotNull(), F.struct("l_extendedprice", -F.col("l_orderkey")))
    return li.groupBy(F.col("l_returnflag").alias("flag")).agg(m.alias("middle"), F.mode("l_linestatus").alias("status"), _r(F.corr("l_quantity", "l_extendedprice"), 5).alias("together"), _r(F.var_pop("l_discount"), 8).alias("spread"), F.bool_or(F.col("l_tax") > 0.07).alias("taxed"), F.max_by("l_orderkey", dearest).alias("dearest"))


@query("SELECT segment, 'A' AS flag, a AS actual FROM (SELECT segment, CAST(sum(actual) FILTER (flag = 'A') AS BIGINT) AS a FROM " + c(G) + " GROUP BY ALL) UNION ALL SELECT segment, 'R', a FROM (SELECT segment, CAST(sum(actual) FILTER (flag = 'R') AS BIGINT) AS a FROM " + c(G) + " GROUP BY ALL)")
def nav_unpivot(spark: SparkSession, sf_dir: str) -> DataFrame:
    wide = navigate.pivot(cube(spark, sf_dir, G), "segment", "flag", ["A", "R"])
    return wide.unpivot("segment", ["A", "R"], "flag", "actual")


@query(f"WITH m AS (SELECT segment, year, CAST(sum(actual) AS BIGINT) AS actual FROM {c(G)} GROUP BY ALL) SELECT segment, year, actual, dense_rank() OVER w AS place, ntile(2) OVER w AS half, round(percent_rank() OVER w, 6) + 0.0 AS rank_share, round(cume_dist() OVER w, 6) + 0.0 AS below, lead(actual) OVER (PARTITION BY segment ORDER BY year) AS following, CAST(sum(actual) OVER (PARTITION BY segment ORDER BY year ROWS BETWEEN 1 PRECEDING AND 1 FOLLOWING) AS BIGINT) AS around FROM m WINDOW w AS (PARTITION BY segment ORDER BY actual DESC, year)")
def window_ranks(spark: SparkSession, sf_dir: str) -> DataFrame:
    m = navigate.aggregate(cube(spark, sf_dir, G), ["segment", "year"]).drop("n_cells")
    w, t = Window.partitionBy("segment").orderBy(F.desc("actual"), "year"), Window.partitionBy("segment").orderBy("year")
    return m.select("segment", "year", "actual", F.dense_rank().over(w).alias("place"), F.ntile(2).over(w).alias("half"), _r(F.percent_rank().over(w)).alias("rank_share"), _r(F.cume_dist().over(w)).alias("below"), F.lead("actual").over(t).alias("following"), F.sum("actual").over(t.rowsBetween(-1, 1)).alias("around"))


@query("SELECT doc_id, source, n_chars FROM (SELECT doc_id, source, n_chars, row_number() OVER (PARTITION BY source ORDER BY n_chars DESC, doc_id) AS k FROM documents) WHERE k <= 2")
def top_per_member(spark: SparkSession, sf_dir: str) -> DataFrame:
    k = F.row_number().over(Window.partitionBy("source").orderBy(F.desc("n_chars"), "doc_id"))
    return read(spark, sf_dir, "documents").withColumn("k", k).where("k <= 2").select("doc_id", "source", "n_chars")


@query("SELECT (SELECT count(*) FROM (SELECT lang FROM documents WHERE source = 'src0' INTERSECT SELECT lang FROM documents WHERE source = 'src1')) AS both_have, (SELECT count(*) FROM (SELECT source FROM documents UNION SELECT CAST(label AS VARCHAR) FROM embeddings)) AS any_has")
def set_operations(spark: SparkSession, sf_dir: str) -> DataFrame:
    d, e = read(spark, sf_dir, "documents"), read(spark, sf_dir, "embeddings")
    of = lambda s: d.where(F.col("source") == s).select("lang")
    both = of("src0").intersect(of("src1")).agg(F.count("*").alias("both_have"))
    return both.crossJoin(d.select("source").union(e.select(F.col("label").cast("string"))).distinct().agg(F.count("*").alias("any_has")))


@query("SELECT doc_id FROM documents WHERE substr(md5('sample|' || CAST(doc_id AS VARCHAR)), 1, 1) IN ('0', '1') ")
def sample_by_hash(spark: SparkSession, sf_dir: str) -> DataFrame:
    """About an eighth of the rows, the same on every run and engine."""
    key = F.substring(F.md5(F.concat(F.lit("sample|"), F.col("doc_id").cast("string"))), 1, 1)
    return read(spark, sf_dir, "documents").where(key.isin("0", "1")).select("doc_id")


@query("SELECT upper(split_part(p_name, ' ', 1)) AS adjective, lpad(CAST(p_size AS VARCHAR), 3, '0') AS size, count(*) AS n FROM part WHERE p_name LIKE '%e%' GROUP BY ALL")
def string_parts(spark: SparkSession, sf_dir: str) -> DataFrame:
    p = read(spark, sf_dir, "part").where(F.col("p_name").like("%e%"))
    return p.groupBy(F.upper(F.split_part("p_name", F.lit(" "), F.lit(1))).alias("adjective"), F.lpad(F.col("p_size").cast("string"), 3, "0").alias("size")).agg(F.count("*").alias("n"))


@query("SELECT CAST(date_trunc('month', o_orderdate)::DATE AS VARCHAR) AS month, count(*) AS n, CAST(min(datediff('day', DATE '1995-01-01', o_orderdate::DATE)) AS INTEGER) AS first_day FROM orders WHERE o_orderdate >= TIMESTAMP '1996-01-01' AND o_orderdate < TIMESTAMP '1997-01-01' GROUP BY ALL")
def date_months(spark: SparkSession, sf_dir: str) -> DataFrame:
    o = read(spark, sf_dir, "orders").where((F.col("o_orderdate") >= "1996-01-01") & (F.col("o_orderdate") < "1997-01-01"))
    return o.groupBy(F.trunc("o_orderdate", "month").cast("string").alias("month")).agg(F.count("*").alias("n"), F.min(F.datediff(F.col("o_orderdate"), F.lit("1995-01-01"))).alias("first_day"))


@query("SELECT vec_id, len(list_filter(embedding, lambda x: x > 0)) AS positive, round(list_sum(list_transform(embedding, lambda x: CAST(x AS DOUBLE) * x)), 5) + 0.0 AS square, CAST(list_position(embedding, list_min(embedding)) AS BIGINT) AS lowest FROM embeddings")
def array_functions(spark: SparkSession, sf_dir: str) -> DataFrame:
    e = F.col("embedding")
    square = F.aggregate(e, F.lit(0.0), lambda s, x: s + x.cast("double") * x)
    return read(spark, sf_dir, "embeddings").select("vec_id", F.size(F.filter(e, lambda x: x > 0)).cast("long").alias("positive"), _r(square, 5).alias("square"), F.array_position(e, F.array_min(e)).alias("lowest"))


@query("SELECT event_type, CAST(ts::DATE AS VARCHAR) AS day, count(*) AS n, count(*) FILTER (CAST(json_extract(props, '$.k') AS INTEGER) >= 50) AS high FROM events GROUP BY ALL")
def json_struct(spark: SparkSession, sf_dir: str) -> DataFrame:
    e = read(spark, sf_dir, "events").withColumn("p", F.from_json("props", "k int"))
    return e.groupBy("event_type", F.to_date("ts").cast("string").alias("day")).agg(F.count("*").alias("n"), F.count_if(F.col("p.k") >= 50).alias("high"))


@query("SELECT n_name, count(DISTINCT c_custkey) AS customers, count(DISTINCT s_suppkey) AS suppliers FROM nation LEFT JOIN customer ON c_nationkey = n_nationkey LEFT JOIN supplier ON s_nationkey = n_nationkey GROUP BY ALL")
def join_hinted(spark: SparkSession, sf_dir: str) -> DataFrame:
    """Each side is aggregated before the join, so that it meets 25 rows; hints name the strategies."""
    n = read(spark, sf_dir, "nation")
    k = read(spark, sf_dir, "customer").groupBy(F.col("c_nationkey").alias("n_nationkey")).agg(F.countDistinct("c_custkey").alias("customers"))
    s = read(spark, sf_dir, "supplier").groupBy(F.col("s_nationkey").alias("n_nationkey")).agg(F.countDistinct("s_suppkey").alias("suppliers"))
    out = n.join(k.hint("merge"), "n_nationkey", "left").join(s.hint("shuffle_hash"), "n_nationkey", "left")
    return out.select("n_name", F.coalesce("customers", F.lit(0)).alias("customers"), F.coalesce("suppliers", F.lit(0)).alias("suppliers"))


@query()
def table_function_walk(spark: SparkSession, sf_dir: str) -> DataFrame:
    """A walk of six steps for each user of the events table, whose id is the seed."""
    from .functions.tables import register

    register(spark)
    users = f"SELECT DISTINCT user_id FROM parquet.`{sf_dir}/events.parquet` WHERE user_id IS NOT NULL"
    return spark.sql(f"SELECT u.user_id AS seed, w.step, w.shown, w.gone FROM ({users}) u, LATERAL walk_views('product,customer,flag,time', u.user_id, 6) w")


@query(_NOW + " SELECT round(sum(actual / t * ln((actual / t) / (expected / t))), 6) + 0.0 AS divergence FROM e")
def divergence_udaf(spark: SparkSession, sf_dir: str) -> DataFrame:
    """The grouped pandas aggregate, for comparison with the composed sum."""
    from .functions.gains import divergence_udaf as udaf

    now = _now(spark, sf_dir)[1]
    t = now.agg(F.sum("actual").alias("_t"))
    shares = now.crossJoin(F.broadcast(t)).select((F.col("actual") / F.col("_t")).alias("p"), (F.col("expected") / F.col("_t")).alias("q"))
    return shares.groupBy().agg(udaf()("p", "q").alias("divergence")).select(_r("divergence").alias("divergence"))


@query("SELECT user_id, event_id, CAST(epoch(date_trunc('second', lead(ts) OVER w)) - epoch(date_trunc('second', ts)) AS BIGINT) // 60 AS minutes FROM events WINDOW w AS (PARTITION BY user_id ORDER BY ts, event_id) QUALIFY lead(ts) OVER w IS NOT NULL")
def dwell_minutes(spark: SparkSession, sf_dir: str) -> DataFrame:
    d = profile.dwell(read(spark, sf_dir, "events")).where("dwell_s is not null")
    return d.select("user_id", "event_id", F.floor(F.col("dwell_s") / 60).alias("minutes"))


@query("SELECT user_id, event_id, round(epoch(lead(ts) OVER w) - epoch(ts), 3) + 0.0 AS dwell_s, event_type = 'purchase' AS marked FROM events WINDOW w AS (PARTITION BY user_id ORDER BY ts, event_id) QUALIFY lead(ts) OVER w IS NOT NULL")
def stream_dwell(spark: SparkSession, sf_dir: str) -> DataFrame:
    return rounded(_streamed(spark, visits.dwell(visits.source(spark, sf_dir))), "dwell_s", digits=3)


@query("WITH g AS (SELECT user_id, ts, event_id, CASE WHEN ts - lag(ts) OVER w < INTERVAL 30 MINUTE THEN 0 ELSE 1 END AS fresh FROM events WINDOW w AS (PARTITION BY user_id ORDER BY ts, event_id)), s AS (SELECT user_id, ts, sum(fresh) OVER (PARTITION BY user_id ORDER BY ts, event_id ROWS UNBOUNDED PRECEDING) AS k FROM g) SELECT user_id, count(*) AS n FROM s GROUP BY user_id, k HAVING max(ts) + INTERVAL 30 MINUTE <= (SELECT max(ts) - INTERVAL 1 HOUR FROM events)")
def stream_sessions(spark: SparkSession, sf_dir: str) -> DataFrame:
    return _streamed(spark, visits.sessions(visits.source(spark, sf_dir))).select("user_id", "n")


@query()
def best_in_order_vs_sequential(spark: SparkSession, sf_dir: str) -> DataFrame:
    """What one pass gains against one sum after another, and whether it names what was planted."""
    own = workload.plant(cube(spark, sf_dir, "docs_volume"), {"lang": "fr", "source": "src3"}, 6)
    store = scaling.fit_cells(own, []).store
    rows = topn.one_pass(store, own.spec, 3, ["lang", "source", "len_bucket"]).collect()
    now = metrics.generalised_divergence(store).first().divergence
    views = topn.sequential(own, [], 3)
    then = metrics.generalised_divergence(scaling.fit_cells(own, views).store).first().divergence
    q = metrics.selection_quality(sum(r.gain for r in rows), max(now, 1e-9), now - then, [(r["lang"], r["source"]) for r in rows], [("fr", "src3")])
    return spark.createDataFrame([(k, round(float(v), 4)) for k, v in {("of_all_to_learn" if k == "of_best" else k): v for k, v in q.items()}.items()], "measure string, value double")
