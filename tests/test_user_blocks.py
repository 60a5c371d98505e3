"""Walks over blocks of whole users: held to the walks in arrays, and to reading no link on the driver."""

import numpy as np
import pytest
from pyspark.sql import functions as F

from geosig.operators import graph, user_blocks, walks
from geosig.plans.experiments import ORACLES, QUERIES


@pytest.fixture(scope="module")
def hist(spark):
    rng = np.random.default_rng(7)
    rows = [(int(u), int(p) * 10, int(t), i) for u in range(30) for t in range(u % 4) for i, p in enumerate(rng.integers(0, 25, rng.integers(1, 9)))]
    rows += [(99, 70, 0, 0), (98, 500, 0, 0), (5, None, 0, 50), (None, 30, 0, 0)]  # users of one visit, a place of one, nulls
    rows += [(7, 20, 1000 + i, 0) for i in range(12)]
    return spark.createDataFrame([(*r, 60.0) for r in rows], "user_id long, loc_id long, trip_id long, seq long, dur_s double").persist()


def scores(df, *columns):
    return {r["id"]: tuple(r[c] for c in columns) for r in df.collect()}


@pytest.mark.parametrize("in_block", [5, 500_000])
def test_blocks_give_the_vectors_of_arrays(spark, hist, monkeypatch, in_block):
    monkeypatch.setattr(user_blocks._blocks, "__defaults__", (in_block,))
    whole = hist.filter("user_id is not null and loc_id is not null").persist()
    got = user_blocks.hits_and_walk_by_caps(hist, (1, 3, 1000), rounds=6)
    for cap in (1, 3, 1000):
        m = graph.cap_visits(graph.user_location_graph(whole), cap)
        a, b = scores(walks.rank_hits(m, 6).scores, "score"), scores(walks.walk_user_location(m, rounds=6).scores, "score")
        mine = scores(got.filter(F.col("cap") == cap), "a", "b")
        assert mine.keys() == a.keys() == b.keys()
        assert all(np.allclose(mine[i], a[i] + b[i], atol=1e-12) for i in mine)
    forms = scores(user_blocks.two_layer_forms(hist, rounds=6), "collapsed", "nested")
    m, ut = graph.user_location_graph(whole), graph.user_trips(hist.filter("user_id is not null"))
    a, b = (scores(walks.walk_two_layer(m, ut, form=f, rounds=6).scores, "score") for f in ("collapsed", "nested"))
    assert forms.keys() == a.keys() == b.keys()
    assert all(np.allclose(forms[i], a[i] + b[i], atol=1e-12) for i in forms)


def test_many_places_go_through_joins(spark, hist, monkeypatch):
    want = scores(user_blocks.hits_and_walk_by_caps(hist, (2,), rounds=3), "a", "b"), scores(user_blocks.two_layer_forms(hist, rounds=3), "collapsed", "nested")
    monkeypatch.setattr(user_blocks, "MOST_TOGETHER", 10)
    whole = hist.filter("user_id is not null and loc_id is not null")
    got = scores(user_blocks.hits_and_walk_by_caps(whole, (2,), rounds=3), "a", "b"), scores(user_blocks.two_layer_forms(whole.union(hist.filter("false")), rounds=3), "collapsed", "nested")
    assert got[0].keys() == want[0].keys() and all(np.allclose(got[0][i], want[0][i], atol=1e-12) for i in want[0])
    assert got[1].keys() == want[1].keys()


def test_no_visits(spark, hist):
    assert user_blocks.hits_and_walk_by_caps(hist.filter("false"), (1, 2), rounds=3).count() == 0
    assert user_blocks.two_layer_forms(hist.filter("false"), rounds=3).count() == 0


@pytest.mark.parametrize("name", ["cap_agreement", "form_gap"])
def test_queries_fetch_no_link(spark, sf, monkeypatch, name):
    import duckdb

    def never(df, arrays):
        raise AssertionError("links came to the driver")

    monkeypatch.setattr(walks, "_fetched", never)
    got = QUERIES[name](spark, sf).toPandas()
    c = duckdb.connect()
    for t in ("region", "nation", "customer", "supplier", "part", "orders", "lineitem"):
        c.sql(f"create view {t} as select * from '{sf}/{t}.parquet'")
    want = c.sql(ORACLES[name]).df()[list(got.columns)]
    order = list(got.columns)[0]
    assert np.allclose(got.sort_values(order), want.sort_values(order), atol=1e-6) and len(got) == len(want)
