import pytest
from pyspark.sql import functions as F

from cube_explorer import profile
from cube_explorer.operators import regions, scaling, topn
from cube_explorer.session import Session
from cube_explorer.sources import sinks
from cube_explorer.sources.tables import cube, read
from cube_explorer.spec import ViewSpec
from cube_explorer.streaming import visits

V = ViewSpec.of


@pytest.fixture(scope="module")
def docs(spark, sf):
    return cube(spark, sf, "docs_volume")


def test_session_returns_at_once_and_answers_after_all(docs):
    own = Session(docs)
    own.submit(V("lang"))
    own.submit(V("lang", "source"))
    assert max(x["seconds"] for x in own.log) < 0.5
    got = own.best(5).collect()
    assert V("lang", "source") in own.views
    want = topn.cells(scaling.fit_cells(docs, own.views).store, docs.spec, 5).collect()
    assert [r.gain for r in got] == pytest.approx([r.gain for r in want], rel=1e-4)
    own.submit(V("len_bucket"), sync=True)
    assert 0 <= own.model.residual < 1e-3 and own.model.counters.sweeps > 0
    own.close()


def test_session_reports_a_bad_view(docs):
    own = Session(docs)
    with pytest.raises(ValueError):
        own.submit(V("nope"))
    own.close()


def test_profile_is_the_same_after_reload(spark, docs, tmp_path):
    own = profile.Profile("docs", 7, [V("lang"), V("len_bucket", lang="en")])
    model = own.model(docs)
    own.save(spark, str(tmp_path), model)
    profile.Profile("docs", 8, [V("source")]).save(spark, str(tmp_path))
    back, again = profile.Profile.resume(spark, str(tmp_path), "docs", 7)
    assert back.views == own.views
    assert again.store.agg(F.sum(F.col("expected") * F.col("n_cells"))).first()[0] == pytest.approx(docs.total, rel=1e-6)
    assert own.forget(V("lang")).views == [V("len_bucket", lang="en")]
    faded = own.fade({V("lang"): 1.0, V("len_bucket", lang="en"): 1.0}, 1.0).model(docs)
    spread = lambda m: m.store.agg(F.stddev("expected")).first()[0]
    assert spread(faded) < spread(model)
    assert faded.store.agg(F.sum(F.col("expected") * F.col("n_cells"))).first()[0] == pytest.approx(docs.total, rel=1e-6)


def test_a_fresh_view_stays_where_an_old_one_fades(docs):
    views = [V("lang"), V("source")]
    faded = profile.Profile("docs", 1, views).fade({V("lang"): 10.0, V("source"): 0.0}, 1.0).model(docs, 1e-9)
    only = profile.Profile("docs", 1, [V("source")]).model(docs, 1e-9)
    off = lambda m, c: m.store.groupBy(c).agg((F.abs(F.sum(F.col("expected") * F.col("n_cells")) / F.sum("actual") - 1)).alias("r")).agg(F.max("r")).first()[0]
    want = {r.source: r.e for r in only.store.groupBy("source").agg(F.sum(F.col("expected") * F.col("n_cells")).alias("e")).collect()}
    got = {r.source: r.e for r in faded.store.groupBy("source").agg(F.sum(F.col("expected") * F.col("n_cells")).alias("e")).collect()}
    assert all(got[k] == pytest.approx(want[k], rel=0.2) for k in want) and off(faded, "source") < off(faded, "lang")
    kept = profile.Profile("docs", 1, views).fade({}, 1.0).model(docs, 1e-9)
    assert off(kept, "source") < 1e-6 and off(kept, "lang") < 1e-6


def test_both_solvers_stop_alike(docs):
    views = [V("lang"), V("len_bucket"), ViewSpec.own("len_bucket >= 12", ("len_bucket",)), V("source", lang="en")]
    one, many = (scaling.fit_regions(regions.of_views(docs, views).rows, views, 1e-4, solver=s) for s in ("single_task", "distributed"))
    assert one.counters.sweeps == many.counters.sweeps and one.counters.applications >= many.counters.applications
    assert one.residual == pytest.approx(many.residual, rel=1e-3) and one.residual <= 1e-4
    key = lambda m: {tuple(r[c] for c in m.store.columns if c != "expected"): r.expected for r in m.store.collect()}
    a, b = key(one), key(many)
    assert a.keys() == b.keys() and all(a[k] == pytest.approx(b[k], rel=1e-9) for k in a)
    # sums that can't hold together: the residual says so on either side
    odd = [V("lang"), ViewSpec.own("lang = 'en'", ("lang",), 1.0)]
    for solver in ("single_task", "distributed"):
        assert scaling.fit_regions(regions.of_views(docs, odd).rows, odd, 1e-6, 5, solver=solver).residual > 0.5


def test_stream_dwell_equals_batch_dwell(spark, sf):
    q = visits.dwell(visits.source(spark, sf)).writeStream.outputMode("append").format("memory").queryName("dwell_test").trigger(availableNow=True).start()
    q.awaitTermination()
    got = {r.event_id: round(r.dwell_s) for r in spark.table("dwell_test").collect()}
    want = {r.event_id: r.dwell_s for r in profile.dwell(read(spark, sf, "events")).where("dwell_s is not null").collect()}
    assert got.keys() == want.keys() and all(abs(got[k] - want[k]) <= 1 for k in want)


def test_absorb_and_windows(spark, sf, tmp_path):
    seen = []
    q = visits.absorb(visits.first_looks(visits.source(spark, sf)), lambda df, i: seen.append((i, df.count())), str(tmp_path / "c"))
    q.awaitTermination()
    assert sum(n for _, n in seen) == read(spark, sf, "events").count()
    for df, name in ((visits.sessions(visits.source(spark, sf)), "s_test"), (visits.daily(visits.source(spark, sf), slide="12 hours"), "d_test")):
        q = df.writeStream.outputMode("append").format("memory").queryName(name).trigger(availableNow=True).start()
        q.awaitTermination()
        assert spark.table(name).count() > 0


def test_sinks(spark, docs, tmp_path):
    df = docs.base.withColumns({"cube_id": F.lit("d"), "user_id": F.lit(1)})
    sinks.parquet(df, str(tmp_path / "p"))
    sinks.parquet(df.withColumn("user_id", F.lit(2)), str(tmp_path / "p"))
    assert spark.read.parquet(str(tmp_path / "p")).count() == 2 * docs.n_cells
    sinks.answers(docs.base, str(tmp_path / "j"))
    assert spark.read.json(str(tmp_path / "j")).count() == docs.n_cells


def test_pins_reach_the_scan(spark, sf):
    plan = read(spark, sf, "documents").where("n_chars > 0")._jdf.queryExecution().executedPlan().toString()
    assert "PushedFilters" in plan and "GreaterThan(n_chars,0)" in plan
    assert regions.of_views(cube(spark, sf, "docs_volume"), [V("lang")]).rows.columns[0] == "stratum"
