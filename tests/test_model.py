import math

import numpy as np
import pytest
from hypothesis import given, settings
from hypothesis import strategies as st
from pyspark.sql import functions as F

from cube_explorer.functions.gains import gain_value
from cube_explorer.operators import baselines, drill, metrics, navigate, regions, scaling, topn, workload
from cube_explorer.operators.cube import append_facts, build_cube
from cube_explorer.operators.system import Fact, System
from cube_explorer.plans import relations, rewrite, router
from cube_explorer.sources.tables import cube
from cube_explorer.spec import CubeSpec, Dimension, ViewSpec

V = ViewSpec.of


@pytest.fixture(scope="module")
def docs(spark, sf):
    own = cube(spark, sf, "docs_volume")
    own.base.cache()
    return own


def system(actual, expected=None):
    a = np.asarray(actual, float)
    return System(np.ones(len(a)), a, np.full(len(a), a.sum() / len(a)) if expected is None else expected)


def test_disjoint_after_rewriting_needs_one_sweep():
    own = system([0.15] * 5 + [0.05] * 5)
    own.add([Fact(np.arange(10), 1.0, 10.0)], rewrite=True)
    own.add([Fact(np.arange(5), 0.75, 5.0)], rewrite=True)
    assert own.fit(1e-12, 5) == 1
    assert np.allclose(own.expected, [0.15] * 5 + [0.05] * 5)
    raw = system([0.15] * 5 + [0.05] * 5)
    raw.add([Fact(np.arange(10), 1.0, 10.0)])
    raw.add([Fact(np.arange(5), 0.75, 5.0)])
    assert raw.fit(1e-12, 500) > 20


def test_repeated_view_keeps_its_fact_once():
    own = system(np.arange(1.0, 11))
    for _ in range(2):
        own.add([Fact.of(np.arange(5), own), Fact.of(np.arange(5, 10), own)], rewrite=True)
    assert len(own.facts) == 2 and own.residual(own.originals) > 0
    own.fit(1e-12)
    assert own.residual(own.originals) < 1e-9


def test_remainder_is_applied_though_nothing_overlaps_it():
    own = system(np.arange(1.0, 11))
    own.add([Fact.of(np.arange(10), own)], rewrite=True)
    own.fit_pruned(1)
    own.add([Fact.of(np.array([0, 1]), own)], rewrite=True)
    own.fit_pruned(1)
    assert own.residual(own.originals) < 1e-6


@settings(max_examples=40, deadline=None)
@given(st.integers(0, 10_000))
def test_rewriting_and_pruning_keep_the_optimum(seed):
    r = np.random.default_rng(seed)
    a = r.gamma(0.6, 1, 24)
    shape = np.arange(24).reshape(4, 3, 2)
    views = []
    for _ in range(4):
        i = r.integers(0, 4)
        views.append([x.ravel() for x in (shape[i].T if r.random() < 0.5 else shape)])
    full, fast = system(a), system(a)
    for v in views:
        full.add([Fact.of(m, full) for m in v])
        full.fit(1e-10, 2000)
        new = [Fact.of(m, fast) for m in v]
        fast.add(new, rewrite=True)
        fast.fit_pruned(sum(any(f is x for x in new) for f in fast.facts), 1e-10, 0.0, 2000)
    assert np.allclose(full.expected, fast.expected, rtol=1e-5, atol=1e-8)
    assert fast.counters.applications <= full.counters.applications


def test_influence_of_the_worked_example(spark):
    rows = spark.createDataFrame([(i, "x" if i < 10 else "y", "d", 1) for i in range(100)], "id int, a string, d string, n_cells int")
    got = {(r.i, r.k): r.influence for r in relations.influence(relations.incidence(rows, [V("a"), V("d")], "id"), "id").collect()}
    assert got["0|x", "1|d"] == pytest.approx(0.1) and got["1|d", "0|x"] == pytest.approx(1.0)


def test_all_representations_agree(docs):
    views = [V("lang"), V("source", lang="en"), V("len_bucket")]
    detailed = scaling.fit_detailed(docs, views, sweeps=4).store
    key = ["lang", "source", "len_bucket"]
    want = {tuple(r[k] for k in key): r.expected for r in detailed.collect()}
    for model in (scaling.fit_factored(docs, views, 4),):
        got = {tuple(r[k] for k in key): r.expected for r in scaling.attach_expected(docs, model).collect()}
        assert got.keys() == want.keys() and all(got[k] == pytest.approx(want[k], rel=1e-9) for k in want)
    store = regions.of_views(docs, views)
    sums = {}
    for kind in ("distributed", "single_task"):
        out = scaling.fit_regions(store.rows, views, sweeps=4, solver=kind).store
        sums[kind] = metrics.summary(out).first()
        assert out.agg(F.sum("n_cells")).first()[0] == docs.n_cells
    cells = metrics.summary(detailed).first()
    for s in sums.values():
        for m in ("entropy", "divergence", "square_error"):
            assert s[m] == pytest.approx(cells[m], rel=1e-8)


def test_refining_step_by_step_gives_the_same_regions(docs):
    views = [V("lang"), V("source", lang="en"), V("len_bucket", source="src1")]
    store = regions.init(docs)
    for v in views:
        store = regions.refine(docs, store, v)
    key = [*store.levels, "n_cells", "actual"]
    step = sorted(map(repr, store.rows.select(*key).collect()))
    once = sorted(map(repr, regions.of_views(docs, views).rows.select(*key).collect()))
    assert step == once


def test_known_sums_are_reproduced_and_divergence_falls(docs):
    views = [V(), V("lang"), V("source")]
    store, last = scaling.start(docs), None
    for v in views * 2:
        now = metrics.generalised_divergence(store).first().divergence
        assert last is None or now <= last + 1e-6
        last, store = now, scaling.apply_view(store, v)
    fitted = scaling.fit_cells(docs, views)
    assert scaling.residual(fitted.store, views) < 1e-5
    assert fitted.store.agg(F.sum("expected")).first()[0] == pytest.approx(docs.total)


def test_every_cell_seen_leaves_nothing(docs):
    store = scaling.sweep(scaling.start(docs), [ViewSpec(docs.spec.finest)], 1)
    m = metrics.summary(store).first()
    assert abs(m.divergence) < 1e-9 and m.square_error < 1e-9


@pytest.mark.parametrize("kind", ["two_sided", "literal"])
def test_one_pass_near_the_optimum(kind):
    r, worst = np.random.default_rng(1), 1.0
    for _ in range(25):
        paths = [(a, b, c) for a in "xy" for b in "pqr" for c in "ij"]
        a = r.gamma(0.6, 1, len(paths))
        e = np.full(len(paths), a.sum() / len(paths))
        best, _ = topn.brute_force(paths, a, e, 4, kind)
        tables = {}
        ratios = topn.grid(topn.RATIOS[kind])
        for p in sorted({p[:2] for p in paths}):
            own = [i for i, x in enumerate(paths) if x[:2] == p]
            tables[p] = topn.choose(topn.leaves([paths[i] for i in own], a[own], e[own], 4, kind, ratios), p)
        top = topn.fold((), [topn.fold((k,), [tables[p] for p in tables if p[0] == k]) for k in "xy"])
        chosen = [p for p, _ in top.rows[-1][4]]
        got = 0.0
        left = {c: [0.0, 0.0] for c in chosen}
        for p, x, y in zip(paths, a, e, strict=True):
            cover = max((c for c in chosen if p[: len(c)] == c), key=len, default=None)
            if cover is not None:
                left[cover][0] += x
                left[cover][1] += y
        got = sum(gain_value(x, y, kind) for x, y in left.values())
        worst = min(worst, got / best)
    assert worst >= 0.98


def test_one_pass_in_spark_matches_the_fold(docs):
    store = scaling.start(docs)
    out = topn.one_pass(store, docs.spec, 3, ["lang", "source"]).collect()
    cells = store.groupBy("lang", "source").agg(F.sum("actual").cast("double").alias("a"), F.sum("expected").alias("e")).collect()
    single = max(gain_value(r.a, r.e) for r in cells)
    assert len(out) <= 3 and sum(r.gain for r in out) >= single - 1e-6
    assert topn.one_pass(store, docs.spec, 0, ["lang", "source"]).count() == 0


def test_one_pass_tells_very_large_ratios_apart(spark):
    rows = [("p", "x", 100.0, 1, 3.0), ("p", "z", 1000.0, 1, 1156.99), ("q", "y", 60.0, 1, 0.01)]
    store = spark.createDataFrame(rows, "a string, b string, actual double, n_cells long, expected double")
    out = topn.one_pass(store, None, 1, ["a", "b"]).collect()
    assert [r.actual for r in out] == [60.0] and out[0].gain == pytest.approx(gain_value(60.0, 0.01))
    assert topn.grid(17, low=0.5, high=30.0) == pytest.approx(topn.grid(17)) and topn.grid(17, high=6000.0)[-1] >= 6000.0


def test_planted_surprise_comes_first(spark, sf):
    own = workload.plant(cube(spark, sf, "grocery_like"), {"r_name": "ASIA", "segment": "BUILDING"}, 6)
    row = topn.one_pass(scaling.start(own), own.spec, 2, ["r_name", "segment", "flag"]).first()
    assert (row["r_name"], row["segment"]) == ("ASIA", "BUILDING")


def test_guided_beats_random(spark):
    own = cube(spark, "/root/testdata/sf0.01", "docs_volume")
    guided, rand = baselines.quality(own, 25, "guided"), baselines.quality(own, 25, "random")
    assert guided.square_error.iloc[-1] <= 0.5 * rand.square_error.iloc[-1]
    assert guided.square_error.iloc[0] == pytest.approx(0.571, abs=0.002)


@pytest.mark.parametrize("seed", [1, 2])
def test_rewriting_and_pruning_halve_the_work(spark, sf, seed):
    own = cube(spark, sf, "brand_sales")
    views = workload.walk(own, 10, seed)
    runs = {m: baselines.propagate(own, views, m) for m in ("detailed", "regions", "ordered")}
    t = {m: baselines.total(r) for m, r in runs.items()}
    assert t["ordered"]["applications"] <= 0.5 * t["regions"]["applications"]
    assert t["regions"]["entries"] <= t["detailed"]["entries"]
    assert all(x["residual"] < 1e-3 for x in t.values())


def test_walk_shows_two_dimensions_at_most(spark, sf):
    own = cube(spark, sf, "grocery_like")
    views = workload.walk(own, 15, 3)
    assert views == workload.walk(own, 15, 3) and views[0] == V()
    for v in views:
        dims = [own.spec.dimension_of(x).name for x in v.shown]
        assert len(dims) == len(set(dims)) <= 2
        assert not set(dims) & {own.spec.dimension_of(x).name for x, _ in v.pins}


def test_relations_and_queue():
    a, ab, pinned = V("A"), V("A", "B"), V("B", A=1)
    assert relations.redundant([a, ab]) == [ab] and relations.redundant([ab, a]) == [ab, a]
    assert relations.more_detailed(pinned, V(A=1)) and relations.subsumes(V(A=1), V("B", A=1, C=2))
    assert relations.apart(V(A=1), V(A=2)) and not relations.apart(V(A=1), V(B=2))
    now = rewrite.parts([V(A=1), V(A=1, C=2), V("B", A=1, C=2)])
    assert now == (rewrite.Part(V(), (V(A=1),)), rewrite.Part(V(A=1), (V(A=1, C=2),)), rewrite.Part(V("B", A=1, C=2)))
    assert rewrite.take(now, V(A=1, C=2)) == now  # known in more detail
    assert rewrite.parts([V("B", A=1, C=2), V("B", A=1)])[-1] == rewrite.Part(V("B", A=1), (V(A=1, C=2),))
    assert rewrite.parts([V("B", A=1), V("C")]) == (rewrite.Part(V("B", A=1)), rewrite.Part(V("C")))  # a partial overlap stays
    two = rewrite.parts([V(A=1), V(C=2)])
    assert two[0] == rewrite.Part(V(), (V(A=1),)) and two[1:] == (rewrite.Part(V(A=1)), rewrite.Part(V(C=2)))  # what both hold isn't known


WALKS = ([V("lang"), V("source", lang="en"), V("len_bucket"), V("len_bucket", lang="en")], [V("source", lang="en"), V("len_bucket", lang="en", source="src1"), V(), V("lang", "source")], [V(lang="en"), V(source="src1"), V("len_bucket", lang="en", source="src1")])


@pytest.mark.parametrize(("views", "solver"), [*((w, "single_task") for w in WALKS), (WALKS[2], "distributed")])
def test_rewritten_and_pruned_is_the_same_model(docs, views, solver):
    rows = regions.of_views(docs, views).rows
    plain = scaling.fit_regions(rows, views, 1e-8, solver="single_task")
    own = scaling.fit_pruned(rows, rewrite.parts(views), None, 1e-8, solver=solver, max_sweeps=80)
    assert own.residual <= 1e-8 and own.counters.sweeps > 0
    keys = [c for c in rows.columns if c in docs.spec.levels or c in ("stratum", "n_cells", "actual")]
    values = lambda m: [(r.expected) for r in m.store.orderBy(*keys).collect()]
    assert values(own) == pytest.approx(values(plain), rel=1e-6, abs=1e-6)


def test_parts_apart_need_one_application_each(docs):
    views = [V("lang"), V("source", lang="en")]
    rows = regions.of_views(docs, views).rows
    for solver in ("single_task", "distributed"):
        own = scaling.fit_pruned(rows, rewrite.parts(views), solver=solver)
        assert own.counters.sweeps == 1 and own.counters.applications == own.counters.entries == rows.count()
    later = scaling.fit_pruned(own.store, rewrite.parts(views), [], solver="distributed")
    assert later.counters.applications == 0 and later.residual <= 1e-6


def test_router_takes_the_smallest_cover(docs):
    small, large = router.build(docs, ("lang",)), router.build(docs, ("lang", "source"))
    assert router.route(V("lang"), [large, small]) is small
    assert router.route(V("len_bucket"), [large, small]) is None
    assert router.route(V("lang", source="src1"), [large, small]) is large


def test_cube_edges(spark):
    spec = CubeSpec("x", (Dimension("a", ("a",)), Dimension("b", ("b",))))
    facts = spark.createDataFrame([("p", 1, 2), ("p", 1, 3), (None, 2, 4)], "a string, b int, measure long")
    own = build_cube(spec, facts)
    assert own.total == 9 and own.n_cells == 2
    dense = build_cube(CubeSpec("x", spec.dimensions, "dense"), facts)
    assert dense.n_cells == 4 and dense.total == 9
    assert append_facts(own, facts).total == 18
    empty = build_cube(spec, facts.where("false"))
    assert empty.n_cells == 0 and empty.total == 0
    losses = spark.createDataFrame([("p", 1, -2)], "a string, b int, measure long")
    with pytest.raises(Exception, match="below zero"):
        build_cube(spec, losses).base.collect()
    assert build_cube(CubeSpec("x", spec.dimensions, negatives="split"), losses).base.first().sign == "loss"
    with pytest.raises(ValueError):
        spec.validate(V("nope"))
    assert ViewSpec.from_json(V("a", b=1).to_json()) == V("a", b=1)


def test_gain_kinds_at_zero():
    assert gain_value(0, 2) == 2 and gain_value(0, 2, "literal") == 0 and gain_value(1, 0) == math.inf
    assert gain_value(1, 1) == 0 and gain_value(3.05, 78.25, "literal") < 0 < gain_value(3.05, 78.25)


def test_navigation(docs):
    g = CubeSpec("g", (Dimension("n", ("nation", "region")), Dimension("y", ("year",))))

    class Own:
        spec = g

    assert navigate.drill(Own, V("region"), "region", "ASIA") == V("nation", region="ASIA")
    assert navigate.roll(Own, V("nation"), "nation") == V("region") and navigate.roll(Own, V("region"), "region") == V()
    assert drill.rank_paths(scaling.start(docs), docs.spec, V("lang")).count() == 2


def test_prior_carries_the_year_before(spark, sf):
    own = cube(spark, sf, "brand_sales")
    store = scaling.start(own, ("carry", "year"))
    assert store.agg(F.sum("expected")).first()[0] == pytest.approx(own.total)


def test_transfer_rate(spark):
    curve = spark.createDataFrame([("m", 0, 1, 0.9), ("m", 1, 3, 0.5)], "method string, step int, n_constraints int, square_error double")
    assert metrics.transfer_rate(curve).orderBy("step").collect()[1].rate == pytest.approx(0.2)
