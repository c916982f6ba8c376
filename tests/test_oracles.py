"""Every registered query of the library: those with an oracle give DuckDB's rows on the smallest tables, the others give rows."""

import glob
import os

import duckdb
import pytest

from eventfacets.registry import ORACLES, QUERIES
from eventfacets.registry.common import GAIN_SQL, PL, Inferred, model_sql, with_
from eventfacets.registry.forecast import EACH
from eventfacets.sources.events import N_TRAIN
from tests.conftest import SF


@pytest.fixture(scope="module")
def duck():
    con = duckdb.connect()
    for p in glob.glob(f"{SF}/*.parquet"):
        con.execute(f"CREATE VIEW {os.path.basename(p)[:-8]} AS SELECT * FROM '{p}'")
    return con


def norm(rows, cols):
    order = sorted(range(len(cols)), key=lambda i: cols[i])
    value = lambda v: round(v, 5) + 0.0 if isinstance(v, float) else v
    return sorted((tuple(value(r[i]) for i in order) for r in rows), key=repr)


@pytest.mark.parametrize("name", sorted(ORACLES))
def test_equals_duckdb(spark, duck, name):
    df = QUERIES[name](spark, SF)
    want = duck.execute(ORACLES[name])
    cols = [c[0] for c in want.description]
    assert sorted(df.columns) == sorted(cols)
    assert norm([tuple(r) for r in df.collect()], df.columns) == norm(want.fetchall(), cols)


@pytest.mark.parametrize("name", sorted(set(QUERIES) - set(ORACLES) - {f"e_{n}" for n in EACH}))  # those are compared below
def test_gives_rows(spark, name):
    assert QUERIES[name](spark, SF).limit(5).collect()


@pytest.fixture(scope="module")
def inferred(spark, duck):
    """The inferred labels and their multi-scale forecast as tables of DuckDB."""
    p = Inferred(spark, SF)
    duck.register("elabels", p.state.select("event_id", "object", "actor", "tick", "z").toPandas())
    duck.register("echat", p.chat.toPandas())
    return duck


@pytest.mark.parametrize("name", sorted(EACH))
def test_end_to_end_equals_sql_on_its_labels(spark, inferred, name):
    ctes, then = EACH[name]
    want = inferred.execute(with_(PL, model_sql("TRUE", N_TRAIN, "elabels"), "chat AS (SELECT * FROM echat)", GAIN_SQL, *ctes, then=then))
    cols = [c[0] for c in want.description]
    df = QUERIES[f"e_{name}"](spark, SF)
    assert norm([tuple(r) for r in df.collect()], df.columns) == norm(want.fetchall(), cols)
