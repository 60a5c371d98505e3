"""Golden vectors of the worked example, reductions, and properties of the chains."""

import numpy as np
import pytest
from pyspark.sql import functions as F

from geosig.operators import graph, walks
from geosig.sources import adapters


def vec(result):
    return [r["score"] for r in result.scores.orderBy("id").collect()]


@pytest.fixture(scope="module")
def example(spark):
    out = {}
    for perturbed in (False, True):
        v = adapters.example_visits(spark, perturbed)
        out[perturbed] = graph.user_location_graph(v).persist(), graph.user_trips(v).persist()
    return out


GOLDEN = {
    "hits": ([0.1651, 0.2676, 0.0661, 0.0935, 0.1286, 0.1675, 0.1117], [0.0508, 0.1557, 0.0946, 0.0304, 0.0404, 0.3589, 0.2692]),
    "stochastic": ([0.1440, 0.2264, 0.1189, 0.1044, 0.1591, 0.1441, 0.1032], [0.1402, 0.2143, 0.1096, 0.1019, 0.1543, 0.1568, 0.1229]),
    "as_printed": ([0.1424, 0.2181, 0.1193, 0.1081, 0.1522, 0.1493, 0.1107], [0.1391, 0.2070, 0.1105, 0.1060, 0.1480, 0.1606, 0.1289]),
    "location_only": ([0.143891, 0.229915, 0.110018, 0.104552, 0.146455, 0.154816, 0.110353], [0.137432, 0.214776, 0.100338, 0.100324, 0.138997, 0.173014, 0.135118]),
    "location": ([0.1729, 0.2132, 0.1008, 0.0944, 0.1373, 0.1428, 0.1386], [0.164992, 0.200656, 0.092716, 0.090601, 0.130005, 0.162131, 0.158898]),
    "collapsed": ([0.167788, 0.203559, 0.108349, 0.086834, 0.149633, 0.144145, 0.139692], [0.162455, 0.193563, 0.100707, 0.084679, 0.143832, 0.159123, 0.155641]),
}


def run(name, m, ut, **more):
    if name == "hits":
        return walks.rank_hits(m, 60, **more)
    if name == "location":
        return walks.walk_location(graph.location_graph(ut), rounds=60, **more)
    if name == "collapsed":
        return walks.walk_two_layer(m, ut, rounds=60, **more)
    return walks.walk_user_location(m, rounds=60, teleport=name, **more)


@pytest.mark.parametrize("name", GOLDEN)
@pytest.mark.parametrize("perturbed", [False, True])
def test_golden(example, name, perturbed):
    assert np.allclose(vec(run(name, *example[perturbed])), GOLDEN[name][perturbed], atol=1.1e-4)


def test_nested_golden_and_form_gap(example):
    nested = vec(walks.walk_two_layer(*example[False], form="nested", rounds=60))
    assert np.allclose(nested, [0.159335, 0.193244, 0.113413, 0.094312, 0.144527, 0.147585, 0.147585], atol=2e-5)
    assert abs(np.abs(np.array(nested) - GOLDEN["collapsed"][0]).sum() - 0.0477) < 1e-3


@pytest.mark.parametrize("name", ["hits", "hits_l2", "as_printed", "location", "collapsed", "nested", "visits", "distances", "distances_to_all"])
def test_joins_give_the_vector_of_arrays(spark, example, name):
    m, ut = example[False]
    places = m.select(F.col("loc_id").alias("id")).distinct().withColumn("x", F.col("id") * F.col("id") * 10.0).withColumn("y", F.col("id") * 3.0)
    there = {
        "hits": lambda **a: walks.rank_hits(m, **a),
        "hits_l2": lambda **a: walks.rank_hits(m, norm="l2", **a),
        "as_printed": lambda **a: walks.walk_user_location(m, teleport="as_printed", **a),
        "location": lambda **a: walks.walk_location(graph.location_graph(ut), **a),
        "collapsed": lambda **a: walks.walk_two_layer(m, ut, **a),
        "nested": lambda **a: walks.walk_two_layer(m, ut, form="nested", **a),
        "visits": lambda **a: walks.walk_two_layer(m, ut, denominator="visits", **a),
        "distances": lambda **a: walks.walk_two_layer_st(m, ut, places, **a),
        "distances_to_all": lambda **a: walks.walk_two_layer_st(m, ut, places, far="all", **a),
    }[name]
    assert np.allclose(vec(there(rounds=3, arrays=0)), vec(there(rounds=3)), atol=1e-12)


def test_joined_rounds_stay_on_the_cluster(example, monkeypatch):
    """No round of the joined walk fetches a table; with arrays the links are fetched once."""
    m, ut = example[False]
    fetched = []
    monkeypatch.setattr(walks, "_fetched", lambda df, arrays: fetched.append(arrays) or None)
    vec(walks.walk_two_layer(m, ut, rounds=2, arrays=0))
    assert not any(fetched)


def test_ranks_over_ranges_are_ranks(spark, monkeypatch):
    scores = spark.range(500).select("id", (F.col("id") * 7919 % 97).cast("double").alias("score"))
    one = {r["id"]: r["rank"] for r in walks.with_rank(scores).collect()}
    monkeypatch.setattr(walks, "MOST_IN_ONE_TASK", 10)
    assert {r["id"]: r["rank"] for r in walks.with_rank(scores).collect()} == one
    assert {r["id"]: r["rank"] for r in walks.with_rank(scores, k=20).collect()} == {i: r for i, r in one.items() if r <= 20}


def test_reductions(example):
    m, ut = example[True]
    assert np.allclose(vec(walks.walk_two_layer(m, ut, ignore_users=True, rounds=40)), vec(walks.walk_location(graph.location_graph(ut), rounds=40)))
    assert np.allclose(vec(walks.walk_two_layer(m, ut, independent_places=True, rounds=40)), vec(walks.walk_user_location(m, rounds=40)))


def test_chain_rows_sum_to_one_and_weights_of_one_are_plain(spark, example):
    m, ut = example[False]
    ids = m.select(F.col("loc_id").alias("id")).distinct()
    shares, trips = walks.visitor_shares(m), walks.trip_shares(ut)
    chain, leak = walks.collapsed_chain(shares, trips, ids, 4)
    for r in walks.chain_row_sums(shares, trips, chain, leak).collect():
        assert all(abs(r[c] - 1) < 1e-12 for c in ("visitors", "least_trip", "most_trip")) and r["least_link"] > 0 and r["leak"] > -1e-12
    # by visits they need not: that is what per-round normalisation is for
    sums = [r["most_trip"] for r in walks.chain_row_sums(shares, walks.trip_shares(ut, m=m, denominator="visits"), chain, leak).collect()]
    assert max(sums) > 1.2 and abs(sum(vec(walks.walk_two_layer(m, ut, denominator="visits", rounds=9))) - 1) < 1e-12
    places = ids.withColumn("x", F.col("id") * 10.0).withColumn("y", F.lit(0.0))
    assert np.allclose(vec(walks.walk_two_layer_st(m, ut, places, 1.0, 1.0, rounds=40)), vec(walks.walk_two_layer(m, ut, rounds=40)))
    st = walks.walk_two_layer_st(m, ut, places, rounds=100, tol=1e-9)
    assert st.converged and abs(sum(vec(st)) - 1) < 1e-9 and all(b <= 0.86 * a + 1e-15 for a, b in zip(st.residuals, st.residuals[1:]))


def test_bad_parameters_and_unsettled(example):
    m, ut = example[False]
    with pytest.raises(ValueError):
        walks.walk_user_location(m, link_prob=1.5)
    assert not walks.walk_location(graph.location_graph(ut), rounds=2, tol=1e-12).converged
    assert np.allclose(vec(walks.walk_location(graph.location_graph(ut), damping=0.0, rounds=5)), 1 / 7)


def test_dangling_place_and_capping(spark, example):
    m, ut = example[False]
    places = spark.createDataFrame([(i,) for i in range(1, 9)], "id long")
    kept = vec(walks.walk_location(graph.location_graph(ut), places, rounds=60))
    assert len(kept) == 8 and abs(sum(kept) - 1) < 1e-9 and kept[7] == min(kept)
    assert graph.cap_visits(m, 1).agg(F.max("n")).first()[0] == 1


def test_walks_under_many_settings_are_those_of_each(spark, sf):
    """Chains blended from sums made once give the vectors of one walk after another."""
    v = adapters.order_visits(spark, sf)
    m, ut = graph.user_location_graph(v).persist(), graph.user_trips(v).persist()
    p = adapters.order_places(spark, sf).select(F.col("loc_id").alias("id"), "x", "y").persist()
    settings = {"a": {"link_prob": 0.1}, "b": {"damping": 0.9}, "c": {"visit_weight": 0.7, "trip_weight": 0.2}}
    want = {(k, r["id"]): r["score"] for k, s in settings.items() for r in walks.walk_two_layer_st(m, ut, p, rounds=4, **s).scores.collect()}
    got = {(r["name"], r["id"]): r["score"] for r in walks.walk_two_layer_many(m, ut, p, settings, 4).collect()}
    assert got == {k: pytest.approx(x, abs=1e-12) for k, x in want.items()}
