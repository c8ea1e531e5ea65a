"""Registered queries against their SQL oracles in DuckDB, at the smallest scale."""

import datetime
import math

import duckdb
import pytest

from iterlearn.queries import ORACLES, QUERIES, core, relational, streams
from iterlearn.sources.tables import SCHEMAS

#: Queries of modules whose plans are small; the model queries run in the engine tests and in the driver's comparison.
SMALL = sorted(n for n, f in QUERIES.items() if n in ORACLES and f.__module__ in (core.__name__, relational.__name__, streams.__name__))


@pytest.fixture(scope="module")
def duck(sf):
    c = duckdb.connect()
    c.execute("SET TimeZone = 'UTC'")
    for t in SCHEMAS:
        c.execute(f"CREATE VIEW {t} AS SELECT * FROM '{sf}/{t}.parquet'")
    return c


def plain(v):
    if v is None:
        return "null"
    if isinstance(v, float):
        return "nan" if math.isnan(v) else repr(v + 0.0)
    if isinstance(v, datetime.datetime):
        return v.replace(tzinfo=None).isoformat()
    return str(v)


@pytest.mark.parametrize("name", SMALL)
def test_query_equals_oracle(spark, sf, duck, name):
    df = QUERIES[name](spark, sf)
    cur = duck.execute(ORACLES[name])
    names = [d[0] for d in cur.description]
    assert sorted(df.columns) == sorted(names)
    got = sorted(tuple(plain(r[c]) for c in sorted(names)) for r in df.collect())
    want = sorted(tuple(plain(r[names.index(c)]) for c in sorted(names)) for r in cur.fetchall())
    assert got == want


def test_every_oracle_has_a_query():
    assert set(ORACLES) <= set(QUERIES) and len(QUERIES) > 150


@pytest.mark.parametrize("name", ["best_threads", "coll_cost_table", "intensity", "metropolis", "scaling_efficiency", "speedup_rollup"])
def test_query_reads_a_table(spark, sf, name, monkeypatch):
    """Columns of a given table are scanned, whether in the returned plan or in a job before it; results equal the SQL."""
    from iterlearn.queries import models
    from iterlearn.sources import tables

    seen = []
    real = tables.load
    for m in (core, models, tables):
        monkeypatch.setattr(m, "load", lambda s, d, t: seen.append(t) or real(s, d, t))
    rows = QUERIES[name](spark, sf).collect()
    c = duckdb.connect()
    for t in SCHEMAS:
        c.execute(f"CREATE VIEW {t} AS SELECT * FROM '{sf}/{t}.parquet'")
    cur = c.execute(ORACLES[name])
    names = [d[0] for d in cur.description]
    assert seen and seen[0] in ORACLES[name]
    assert sorted(tuple(plain(r[c]) for c in names) for r in rows) == sorted(tuple(plain(v) for v in r) for r in cur.fetchall())


def test_plans_push_down_and_prune(spark, sf):
    """Filters reach the scan, only named columns are read, small models are broadcast, big joins are not cross products."""
    plan = lambda name: QUERIES[name](spark, sf)._jdf.queryExecution().toString()
    text = plan("rel_predicates")
    assert "PushedFilters" in text and "l_shipdate" not in text.split("ReadSchema")[1].splitlines()[0]
    assert "BroadcastHashJoin" in plan("rel_broadcast_join")
    assert "CartesianProduct" not in plan("rel_range") and "CartesianProduct" not in plan("rel_interval")
    assert "SortMergeJoin" in plan("rel_smj") and "ShuffledHashJoin" in plan("rel_hash_join")


def test_modes_and_sync_models(spark, sf):
    from iterlearn.plans import sync
    from iterlearn.sources.tables import points

    p = points(spark, sf).persist()
    assert sync.agree(sync.kmeans_by_mode(p, 5))
    r = spark.createDataFrame([(u, i, float((u * i) % 5)) for u in range(20) for i in range(10)], "u long, i long, r double")
    h = sync.compare_sync(r, epochs=2).collect()
    assert {x.sync for x in h} == {"rotation", "locking", "asynchronous", "allreduce"} and all(x.visits == 200 for x in h)
