"""Queries whose data once was made up: each follows the given tables, as its SQL does."""

import duckdb
import pytest

from chunkwise.catalog import ORACLES, QUERIES

NAMES = [
    "admission_verdicts",
    "any_loss_exact",
    "availability_consecutive",
    "availability_scattered",
    "cache_hit_measure",
    "ideal_balance_grid",
    "intro_failure_model",
    "loss_probability_grid",
    "lost_work_bound",
    "lqf_choice_fig4",
    "majorization_choice_fig4",
]


@pytest.fixture(scope="module")
def fewer(tmp_path_factory, sf):
    """The same tables with a part of their rows."""
    out = tmp_path_factory.mktemp("fewer")
    for t, keep in (("lineitem", "l_orderkey % 11 < 5"), ("events", "event_id % 13 < 4")):
        duckdb.execute(f"copy (select * from '{sf}/{t}.parquet' where {keep}) to '{out}/{t}.parquet' (format parquet)")
    return str(out)


def rows(got):
    return sorted((tuple(round(v, 6) if isinstance(v, float) else v for v in r) for r in got), key=repr)


def both(spark, where, name):
    """A query's rows and its SQL's."""
    db = duckdb.connect()
    for t in ("lineitem", "events"):
        db.execute(f"create view {t} as select * from '{where}/{t}.parquet'")
    got, want = QUERIES[name](spark, where), db.execute(ORACLES[name])
    assert sorted(got.columns) == sorted(c[0] for c in want.description)
    return rows(map(tuple, got.select(*[c[0] for c in want.description]).collect())), rows(want.fetchall())


@pytest.mark.parametrize("name", NAMES)
def test_follows_the_tables(spark, sf, fewer, name):
    (all_rows, want_all), (some_rows, want_some) = both(spark, sf, name), both(spark, fewer, name)
    assert all_rows == want_all and some_rows == want_some
    assert all_rows != some_rows
