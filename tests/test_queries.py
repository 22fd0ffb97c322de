"""Every registered query of the library against its SQL in DuckDB, on the smallest tables."""

import pytest

from firstdate import plans

from .conftest import DATA
from .oracle import compare, connection

QUERIES_ = plans.QUERIES
WITHOUT_SQL = sorted(set(plans.QUERIES) - set(plans.SQL))


@pytest.fixture(scope="module")
def duck():
    return connection(DATA)


@pytest.mark.parametrize("name", sorted(plans.SQL))
def test_same_rows(spark, duck, name):
    assert compare(plans.QUERIES[name](spark, DATA), plans.SQL[name], duck) == []


#: What must hold for each row of a query that SQL cannot replay.
HOLDS = {
    "w08_ridge": lambda r: 1500 < r["predicted"] < 2200,
    "w08_table_ridge": lambda r: r["lo"] <= r["mae"] <= r["hi"] and r["n"] > 0 and r["parameter"] in (1.0, 10.0, 100.0),
    "w10_lambda_grid": lambda r: r["mae"] > 0 and r["n"] > 0 and r["fold"] in (0, 1),
    "w12_closer": lambda r: r["nearer"] in ("composition", "narrative", "tie") and (r["nearer"] != "composition" or r["mean_gap_composition"] < r["mean_gap_narrative"]),
    "w13_fitted": lambda r: (len(r["words"]) == r["n_removed"] if r["reached"] else r["n_removed"] is None) and len(set(r["words"])) == len(r["words"]) and (not r["reached"] or (r["new_prediction"] - r["target"]) * (r["predicted"] - r["target"]) <= 1e-6),
    "w24_dense_ridge": lambda r: r["predicted"] is not None,
    "o31_approx": lambda r: all(v is not None for v in r),
    "o35_sketch": lambda r: all(v is not None for v in r),
    "o49_local_sort": lambda r: True,
    "o50_random_sample": lambda r: True,
    "o73_grouped_ridge": lambda r: r["n"] > 0 and r["mae"] >= 0,
}


@pytest.mark.parametrize("name", WITHOUT_SQL)
def test_rows_hold(spark, name):
    rows = QUERIES_[name](spark, DATA).collect()
    assert rows and all(HOLDS[name](r) for r in rows)


def test_entry(spark):
    import __spark_entry__ as e

    rows = {(r["sample"], r["method"]): r for r in e.entry(spark).collect()}
    assert len(rows) == 15
    for sample in ("uniform", "subset", "stratified"):
        mae = {m: rows[sample, m]["mae"] for m in ("rights", "early", "metadata", "content", "combined")}
        assert mae["rights"] >= mae["early"] >= mae["metadata"]
        assert all(rows[sample, m]["lo"] <= mae[m] <= rows[sample, m]["hi"] for m in mae)


def test_every_result_has_rows(spark):
    """A comparison of two empty tables proves nothing."""
    for name in ("o21_anti", "o64_late", "w05_graph", "w16_exclusions", "w21_containment"):
        assert not plans.QUERIES[name](spark, DATA).isEmpty(), name
