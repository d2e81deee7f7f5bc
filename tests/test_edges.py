"""Queries held against their SQL on tables written for a case that the given ones have seldom or never."""

import duckdb
import pandas as pd
import pytest

from test_queries import QUERIES, SQL, rows


def same(spark, tmp_path, name, events):
    """Rows of a query on events (user, time, type, value, k), after comparing them with its SQL."""
    cols = {"event_id": range(len(events)), "ts": pd.to_datetime([e[1] for e in events], format="ISO8601").astype("datetime64[us]"), "user_id": [e[0] for e in events], "event_type": [e[2] for e in events],
            "value": [float(e[3]) for e in events], "props": [f'{{"k": {e[4]}}}' for e in events]}
    pd.DataFrame(cols).to_parquet(tmp_path / "events.parquet")
    con = duckdb.connect()
    con.sql(f"create view events as select * from '{tmp_path}/events.parquet'")
    got = rows(QUERIES[name](spark, str(tmp_path)).toPandas())
    assert got == rows(con.sql(SQL[name]).df())
    return got[1]


def test_overlap_over_a_full_hour_by_a_fraction(spark, tmp_path):
    """59 minutes 59.9 seconds apart, the first within the first second of an hour."""
    assert same(spark, tmp_path, "join_interval_overlap", [(1, "2024-01-01 00:00:00.5", "view", 0, 0), (2, "2024-01-01 01:00:00.4", "view", 0, 0), (3, "2024-01-01 01:00:00.5", "view", 0, 0)]) == ["['V0', 2.0]"]


SPAN = [(1, "2024-01-01 00:00:00.9", "view", 10, 10), (1, "2024-01-01 {}:00:00.1", "view", 10, 10), (2, "2024-01-01 00:00:00.1", "view", 10, 10), (2, "2024-01-01 {}:00:00.05", "view", 10, 10), (3, "2024-01-01 00:00:00.1", "view", 10, 10), (3, "2024-01-01 00:59:59.9", "view", 10, 10)]


@pytest.mark.parametrize("name, hour, n", [("prep_extract_stops", "02", 2), ("prep_stops_session", "01", 2)])
def test_seconds_are_counted_by_their_beginnings(spark, tmp_path, name, hour, n):
    assert len(same(spark, tmp_path, name, [(u, t.format(hour), *x) for u, t, *x in SPAN])) == n


def test_session_ends_at_the_gap(spark, tmp_path):
    """Samples exactly twelve hours apart are in two sessions."""
    hours = [("00:00:00", "01:00:00", "13:00:00", "14:30:00"), ("00:00:00", "02:00:00", "13:59:59.999999")]
    assert len(same(spark, tmp_path, "prep_stops_session", [(u, f"2024-01-01 {t}", "view", 10, 10) for u, ts in enumerate(hours) for t in ts])) == 3


STEPS = [(1, f"2024-01-01 00:00:0{k}", e, 0, 0) for k, e in enumerate(("signup", "view", "click", "view"))]


@pytest.mark.parametrize("name, n", [("cand_cross", 1), ("cte_recursive_paths", 7), ("op_unpivot", 4)])
def test_items_come_from_the_events(spark, tmp_path, name, n):
    got = same(spark, tmp_path, name, STEPS)
    assert len(got) == n and (name != "cand_cross" or got == ["[9.0]"])


def test_lists_of_the_cost_come_from_the_events(spark, tmp_path):
    with pytest.raises(KeyError):  # no SQL: only writes the table
        same(spark, tmp_path, "cost_paths", STEPS)
    got = QUERIES["cost_paths"](spark, str(tmp_path)).collect()
    assert {r["k"]: r["lists"] for r in got} == {1: 3, 2: 3, 3: 2, 4: 1, 5: 0} and all(r["comparisons"] == r["paths"] * r["lists"] for r in got) and len(got) == 35


@pytest.mark.parametrize("name, n", [("scan_category_xml", 4), ("signature_classes", 3)])
def test_categories_come_from_the_parts(spark, tmp_path, name, n):
    part = pd.DataFrame({"p_partkey": [1, 2, 3, 10], "p_brand": ["A", "A", "B", "A"], "p_type": ["PROMO", "SMALL", "SMALL", "LARGE"], "p_size": [5, 20, 50, 30]})
    for t in ("orders", "lineitem", "supplier", "nation", "region"):
        (tmp_path / f"{t}.parquet").symlink_to(f"/root/testdata/sf0.001/{t}.parquet")
    part.to_parquet(tmp_path / "part.parquet")
    con = duckdb.connect()
    con.sql(f"create view part as select * from '{tmp_path}/part.parquet'")
    got = rows(QUERIES[name](spark, str(tmp_path)).toPandas())
    assert got == rows(con.sql(SQL[name]).df()) and len(got[1]) == n
