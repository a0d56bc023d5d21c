import json

import duckdb
import pytest
from oracle import compare, views

import __spark_entry__ as entry
from cube_explorer.queries import ORACLES, QUERIES


@pytest.fixture(scope="module")
def con(sf):
    return views(sf)


def test_flagship(spark):
    df = entry.entry(spark)
    assert df.columns == ["dimension", "level", "gain", "n_members"] and df.count() == 3


@pytest.mark.parametrize("name", sorted(ORACLES))
def test_against_sql(spark, sf, con, name):
    compare(QUERIES[name](spark, sf), con, ORACLES[name])


def falls(rows):
    return rows[-1].square_error < rows[0].square_error and all(a.n_constraints < b.n_constraints for a, b in zip(rows, rows[1:]))


def met(tol):
    return lambda rows: len(rows) >= 5 and all(r.residual <= tol for r in rows) and all(a.entries_stored <= b.entries_stored for a, b in zip(rows, rows[1:]))


def taught(n):
    return lambda rows: 0 < len(rows) <= n and all(r.gain > 0 for r in rows) and [r.gain for r in rows] == sorted((r.gain for r in rows), reverse=True)


#: What the answers of queries without SQL must look like; their methods are held against brute force in test_model.py.
CHECKS = {
    **{f"error_curve_{m}": falls for m in ("guided", "random", "walk")},
    **{f"propagation_{m}": met(1e-6) for m in ("detailed", "regions", "rewrite", "engine_regions", "engine_ordered", "regions_grocery_like", "regions_orders_mix")},
    **{f"propagation_{m}": met(1e-3) for m in ("prune", "ordered", "ordered_grocery_like", "ordered_orders_mix")},
    "answers_by_constraints": lambda rows: all(r.answers == 10 for r in rows) and rows[0].n_constraints < rows[-1].n_constraints,
    "one_pass_top5": taught(5),
    "one_pass_given_view": taught(10),
    "one_pass_best_order": taught(5),
    "planted_found": lambda rows: (rows[0].r_name, rows[0].segment, rows[0].flag) == ("ASIA", "BUILDING", None),
    "autopilot_steps": lambda rows: [r.step for r in rows] == [0, 1, 2] and 0 < rows[0].captured <= rows[1].captured <= rows[2].captured <= 1,
    "summarise_dim": lambda rows: len(rows) <= 9 and all(r.gain >= 0 for r in rows),
    "walk_views_visited": lambda rows: len(rows) == 13 and all(len(json.loads(r.view)["shown"]) <= 2 for r in rows),
    "timed_walk": lambda rows: all(a.at < b.at <= a.at + 2 * b.n_cells for a, b in zip(rows, rows[1:])),
    "table_function_walk": lambda rows: len(rows) == 6 * len({r.seed for r in rows}) > 18 and all(1 <= len(r.shown.split("*")) <= 2 and r.gone not in r.shown.split("*") for r in rows),
    "best_in_order_vs_sequential": lambda rows: {r.measure for r in rows} == {"of_all_to_learn", "of_sequential", "precision"} and all(0 <= r.value for r in rows),
}


@pytest.mark.parametrize("name", sorted(set(QUERIES) - set(ORACLES)))
def test_without_sql(spark, sf, name):
    rows = QUERIES[name](spark, sf).collect()
    assert CHECKS[name](sorted(rows, key=lambda r: r["step"]) if rows and "step" in rows[0] and "seed" not in rows[0] else rows)


def test_guided_learns_faster_than_walks_and_random_sums(spark, sf):
    at = {m: {r.n_constraints: r.square_error for r in QUERIES[f"error_curve_{m}"](spark, sf).collect()} for m in ("guided", "random", "walk")}
    assert at["guided"][26] < at["random"][26]
    assert all(at["guided"][n] < e for n, e in at["walk"].items() if 1 < n <= 26)


def test_equal_prices_go_to_the_smallest_key(spark, sf, tmp_path):
    path = tmp_path / "lineitem.parquet"
    duckdb.sql(f"copy (select l_orderkey + k * 1000000 as l_orderkey, l.* exclude (l_orderkey) from range(4) r(k), '{sf}/lineitem.parquet' l order by k) to '{path}'")
    compare(QUERIES["aggregate_statistics"](spark, str(tmp_path)), views(str(tmp_path)), ORACLES["aggregate_statistics"])


@pytest.mark.parametrize("name", ["stream_dwell", "stream_sessions", "stream_daily_visits"])
def test_streams_answer_through_files(spark, sf, name):
    df = QUERIES[name](spark, sf)
    assert df.inputFiles() and not [t for t in spark.catalog.listTables() if t.name.startswith("cube_")]


def test_worked_examples_follow_their_table(spark, tmp_path):
    duckdb.sql(f"copy (select unnest([5.0, 5.0, 11.0, 33.0, 50.0]) as l_quantity) to '{tmp_path}/lineitem.parquet'")
    duckdb.sql(f"copy (select 7 as user_id, 1 as event_id, 'view' as event_type, timestamp '2024-01-01' as ts union all select 7, 2, 'click', '2024-01-02' union all select 8, 3, 'click', '2024-01-01' union all select 8, 4, 'view', '2024-01-02') to '{tmp_path}/events.parquet'")
    con = views(str(tmp_path))
    for name in ("fit_ten_cell_1", "fit_ten_cell_2", "fit_ten_cell_3_pair", "fit_ten_cell_3_range", "queue_dedupe"):
        compare(QUERIES[name](spark, str(tmp_path)), con, ORACLES[name])
    own = {r.cell: r.expected for r in QUERIES["fit_ten_cell_2"](spark, str(tmp_path)).collect()}
    assert own[1] == pytest.approx(21 / 104 / 5, abs=1e-8) and own[10] == pytest.approx(83 / 104 / 5, abs=1e-8)
    assert {(r.kept, r.n_users) for r in QUERIES["queue_dedupe"](spark, str(tmp_path)).collect()} == {("event_type*day", 2), ("event_type", 1)}
    assert {r.seed for r in QUERIES["table_function_walk"](spark, str(tmp_path)).collect()} == {7, 8}


def test_ten_cells_of_the_worked_example():
    import numpy as np

    from cube_explorer.operators.system import Fact, System

    own = System(np.ones(10), np.full(10, 0.1), np.full(10, 0.1))
    for rows, target in ((range(10), 1.0), (range(5), 0.75), ((2, 6), 0.5)):
        own.add([Fact(np.array(rows), target, float(len(rows)))])
    own.fit(1e-13, 2000)
    assert own.expected == pytest.approx([0.09375, 0.09375, 0.375, 0.09375, 0.09375, 0.03125, 0.125, 0.03125, 0.03125, 0.03125], abs=1e-8)
