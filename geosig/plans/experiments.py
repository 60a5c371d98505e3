"""The comparison's experiments: rankings against planted labels on three data sets, probes, parameter study, forms.

Importing this module completes the registry that ``catalog`` starts.
"""

from __future__ import annotations

from pyspark.sql import DataFrame, Window
from pyspark.sql import functions as F

from geosig.operators import cells, context, graph, metrics, tracks, user_blocks, walks
from geosig.plans import sql as S
from geosig.plans.catalog import ORACLES, QUERIES, ROUNDS, _coords, _graph, _ids, _planted_visits, _stays, _visits, query, r6
from geosig.session import cut
from geosig.sources import adapters
from geosig.sources.tables import table

__all__ = ["ORACLES", "QUERIES"]

# --- a planted world -------------------------------------------------------------
# Places of a high label are visited a little more, and for longer. A few users go to and fro between places of
# the lowest label: repeats that un-normalised counts, and the walk over trips, take for significance.

TRAPS, REPEATS, REPEATER = (40, 44), 40, 97
PLANTED = f"""{S.B}, thin AS (SELECT * FROM visits WHERE (trip_id * 7919 + l_partkey * 104729 + l_linenumber * 31) % 1000 < CASE WHEN loc_id % 50 < 3 THEN 900 WHEN loc_id % 50 < 10 THEN 800 WHEN loc_id % 50 < 25 THEN 700 ELSE 650 END),
  plain AS (SELECT user_id, loc_id, trip_id * 1000000 AS trip_id, seq, entry_ts, dur_s * CASE WHEN loc_id % 50 < 3 THEN 3 WHEN loc_id % 50 < 10 THEN 2 ELSE 1 END AS dur_s FROM thin),
  again AS (SELECT DISTINCT user_id, loc_id, trip_id, entry_ts FROM thin WHERE user_id % {REPEATER} = 0 AND loc_id % 50 BETWEEN {TRAPS[0]} AND {TRAPS[1]}),
  more AS (SELECT user_id, loc_id + CASE WHEN s = 1 THEN 0 WHEN loc_id % 50 < {TRAPS[1]} THEN 1 ELSE {TRAPS[0] - TRAPS[1]} END AS loc_id, trip_id * 1000000 + loc_id * 1000 + k AS trip_id, s AS seq, entry_ts, 600.0 AS dur_s FROM (SELECT user_id, loc_id, trip_id, min(entry_ts) AS entry_ts FROM again GROUP BY ALL), range(1, {REPEATS + 1}) a(k), range(1, 3) b(s)),
  planted AS (SELECT user_id, loc_id, trip_id, seq, entry_ts, dur_s FROM plain UNION ALL SELECT user_id, loc_id, trip_id, seq, entry_ts, dur_s FROM more)"""
LABELS = "SELECT s_suppkey AS loc_id, CASE WHEN s_suppkey % 50 < 3 THEN 2.0 WHEN s_suppkey % 50 < 10 THEN 1.0 WHEN s_suppkey % 50 < 25 THEN 0.0 ELSE -1.0 END AS label FROM supplier"


def planted_world(spark, d) -> DataFrame:
    """Visits (user_id, loc_id, trip_id, seq, entry_ts, dur_s) of the planted world."""
    li = table(spark, d, "lineitem")
    o = table(spark, d, "orders").select("o_orderkey", "o_custkey")
    k = F.col("loc_id") % 50
    order = Window.partitionBy("l_orderkey").orderBy("l_shipdate", "l_linenumber", "l_partkey", "l_suppkey", "l_quantity", "l_extendedprice")
    v = li.join(o, li.l_orderkey == o.o_orderkey).select("l_partkey", "l_linenumber", F.col("o_custkey").alias("user_id"), F.col("l_suppkey").alias("loc_id"), F.col("l_orderkey").alias("trip_id"), F.row_number().over(order).cast("long").alias("seq"), F.col("l_shipdate").cast("timestamp").alias("entry_ts"), (F.col("l_quantity") * 3600).alias("dur_s"))
    thin = v.filter(F.expr("(trip_id * 7919 + l_partkey * 104729 + l_linenumber * 31) % 1000") < F.when(k < 3, 900).when(k < 10, 800).when(k < 25, 700).otherwise(650))
    columns = ["user_id", "loc_id", "trip_id", "seq", "entry_ts", "dur_s"]
    plain = thin.withColumn("dur_s", F.col("dur_s") * F.when(k < 3, 3).when(k < 10, 2).otherwise(1)).withColumn("trip_id", F.col("trip_id") * 1_000_000).select(*columns)
    again = thin.filter((F.col("user_id") % REPEATER == 0) & k.between(*TRAPS)).groupBy("user_id", "loc_id", "trip_id").agg(F.min("entry_ts").alias("entry_ts"))
    more = again.withColumn("k", F.explode(F.sequence(F.lit(1), F.lit(REPEATS)))).withColumn("seq", F.explode(F.array(F.lit(1).cast("long"), F.lit(2).cast("long"))))
    other = F.col("loc_id") + F.when(F.col("seq") == 1, 0).when(k < TRAPS[1], 1).otherwise(TRAPS[0] - TRAPS[1])
    more = more.withColumn("trip_id", F.col("trip_id") * 1_000_000 + F.col("loc_id") * 1000 + F.col("k")).withColumn("loc_id", other).withColumn("dur_s", F.lit(600.0))
    return plain.unionByName(more.select(*columns))


def planted_labels(spark, d) -> DataFrame:
    k = F.col("s_suppkey") % 50
    return table(spark, d, "supplier").select(F.col("s_suppkey").alias("loc_id"), F.when(k < 3, 2.0).when(k < 10, 1.0).when(k < 25, 0.0).otherwise(-1.0).alias("label"))


# --- the three data sets -----------------------------------------------------

DATA = {
    "whole": (PLANTED, "planted"),
    "data1": (PLANTED + ", data1 AS (SELECT * FROM planted WHERE loc_id IN (SELECT id FROM places WHERE n_regionkey = 1))", "data1"),
    "data2": (PLANTED + ", data2 AS (SELECT * FROM planted WHERE loc_id IN (SELECT loc_id FROM planted GROUP BY loc_id HAVING count(DISTINCT user_id) >= 5))", "data2"),
}
DATA["data3"] = (DATA["data2"][0] + ", data3 AS (SELECT * EXCLUDE (times) FROM (SELECT *, row_number() OVER (PARTITION BY user_id, loc_id ORDER BY trip_id, seq) AS times FROM data2) WHERE times <= 5)", "data3")
FIVE = ("hits", "user_location", "location", "two_layer", "two_layer_st")


def data_set(spark, d, name: str, cap: int = 5) -> DataFrame:
    """``data1``: places of one region; ``data2``: places of five users at least; ``data3``: of those the first five visits of a user to a place."""
    v = planted_world(spark, d)
    if name == "data1":
        return v.join(F.broadcast(adapters.order_places(spark, d).filter("n_regionkey = 1").select("loc_id")), "loc_id", "left_semi")
    if name in ("data2", "data3"):
        v = v.join(v.groupBy("loc_id").agg(F.count_distinct("user_id").alias("u")).filter("u >= 5"), "loc_id", "left_semi")
    if name == "data3":
        times = F.row_number().over(Window.partitionBy("user_id", "loc_id").orderBy("trip_id", "seq"))
        v = v.withColumn("times", times).filter(F.col("times") <= cap).drop("times")
    return v


def all_scores(hist: DataFrame, places: DataFrame, methods=context.METHODS, **more) -> DataFrame:
    """(method, id, score) of some methods over one history; both layers are made once."""
    m, ut = cut(graph.user_location_graph(hist), "m"), cut(graph.user_trips(hist), "ut")
    mine = cut(_ids(m).join(places.select(F.col("loc_id").alias("id"), "x", "y"), "id"), "mine")
    out = None
    for name in methods:
        one = context.rank_graph(m, ut, mine, name, ROUNDS, **more).select(F.lit(name).alias("method"), "id", "score")
        out = one if out is None else out.unionByName(one)
    return out


def quality(spark, d, scores: DataFrame, by: str = "method") -> DataFrame:
    out = metrics.quality_by(scores, planted_labels(spark, d), [by])
    return r6(out, *[c for c in out.columns if c != by])


MEASURED = ["map", "p20", "p50", "ndcg20", "ndcg50"]


def _sql_table(name: str, methods=context.METHODS) -> str:
    return S.quality(S.scores_of(*DATA[name], methods), LABELS)


@query(_sql_table("whole"))
def table4_ranking_quality(spark, d):
    """Seven methods by MAP, precision and nDCG, on the whole planted world."""
    return quality(spark, d, all_scores(planted_world(spark, d), adapters.order_places(spark, d)))


@query(_sql_table("data1", FIVE))
def table5_data1_quality(spark, d):
    return quality(spark, d, all_scores(data_set(spark, d, "data1"), adapters.order_places(spark, d), FIVE))


@query(_sql_table("data2", FIVE))
def table6_data2_quality(spark, d):
    return quality(spark, d, all_scores(data_set(spark, d, "data2"), adapters.order_places(spark, d), FIVE))


@query(_sql_table("data3", FIVE))
def table7_data3_quality(spark, d):
    return quality(spark, d, all_scores(data_set(spark, d, "data3"), adapters.order_places(spark, d), FIVE))


@query(f"""WITH {PLANTED}, lab AS ({LABELS}), v AS (SELECT c_mktsegment AS segment, loc_id, count(*) AS n FROM planted JOIN customer ON c_custkey = user_id GROUP BY ALL),
  r AS (SELECT segment, loc_id, row_number() OVER (PARTITION BY segment ORDER BY n DESC, loc_id) AS rank FROM v),
  j AS (SELECT segment, rank, row_number() OVER (PARTITION BY segment ORDER BY rank) AS hit FROM r JOIN lab USING (loc_id) WHERE label > 1.5)
  SELECT round(avg(ap), 6) AS value, count(*) AS contexts FROM (SELECT segment, sum(hit / rank) / count(*) AS ap FROM j GROUP BY segment)""")
def map_over_segments(spark, d):
    """Mean average precision: one ranking a customer segment, averaged over the segments."""
    v = planted_world(spark, d).join(adapters.user_groups(spark, d).select("user_id", "segment"), "user_id")
    scores = v.groupBy("segment", F.col("loc_id").alias("id")).agg(F.count(F.lit(1)).cast("double").alias("score"))
    return r6(metrics.mean_average_precision(scores, planted_labels(spark, d), ["segment"]), "value")


@query(f"SELECT DISTINCT id FROM ({S.ranks(S.scores_of(*DATA['whole'], context.METHODS))}) WHERE rank <= 50")
def pool_of_all_methods(spark, d):
    """What annotators would judge: the first fifty of any of the seven methods."""
    return metrics.ranked_by(all_scores(planted_world(spark, d), adapters.order_places(spark, d)), ["method"]).filter("rank <= 50").select("id").distinct()


@query(f"SELECT method, rank, id, round(score, 6) AS score FROM ({S.ranks(S.scores_of(S.B, 'visits', context.METHODS))}) WHERE rank <= 10")
def top10_all_methods(spark, d):
    ranked = metrics.ranked_by(all_scores(_visits(spark, d), adapters.order_places(spark, d)), ["method"])
    return r6(ranked.filter("rank <= 10").select("method", F.col("rank").cast("long").alias("rank"), "id", "score"), "score")


# --- probes ------------------------------------------------------------------------

CAPS = (1, 2, 5, 1000)


def _sql_cap_agreement() -> str:
    parts = []
    for cap in CAPS:
        g = S.graph(source="planted", base=PLANTED).replace("count(*) AS n, sum(dur_s) AS dur_s FROM used", f"least(count(*), {cap}) AS n, sum(dur_s) AS dur_s FROM used")
        parts.append(f"SELECT {cap}::BIGINT AS cap, h.id, h.score AS a, u.score AS b FROM ({S.method(g, 'hits')}) h JOIN ({S.method(g, 'user_location')}) u USING (id)")
    both = " UNION ALL ".join(f"({p})" for p in parts)
    return f"WITH both_ AS MATERIALIZED ({both}), r AS (SELECT cap, row_number() OVER (PARTITION BY cap ORDER BY round(a, 9) DESC, id) AS ra, row_number() OVER (PARTITION BY cap ORDER BY round(b, 9) DESC, id) AS rb FROM both_) SELECT cap, round(corr(ra, rb), 6) AS rho, round(count(*) FILTER (ra <= 20 AND rb <= 20) / 20, 6) AS overlap FROM r GROUP BY cap"


@query(_sql_cap_agreement())
def cap_agreement(spark, d):
    """How near HITS comes to the user-location walk as visits of a user to a place are capped."""
    out = user_blocks.hits_and_walk_by_caps(planted_world(spark, d), CAPS, rounds=ROUNDS)
    return r6(metrics.agreement_by(out, ["cap"]), "rho", "overlap")


@query(f"WITH n AS (WITH {PLANTED} SELECT loc_id AS id, count(DISTINCT user_id) AS users, count(*) AS visits FROM planted GROUP BY loc_id), r AS ({S.ranks(S.scores_of(*DATA['whole'], context.METHODS))}) SELECT method, round(avg(users / visits), 6) AS users_a_visit FROM r JOIN n USING (id) WHERE rank <= 20 GROUP BY method")
def few_visitors_of_the_first(spark, d):
    """Users a visit among each method's first twenty: low where few users' repeats make a place."""
    v = planted_world(spark, d)
    ranked = metrics.ranked_by(all_scores(v, adapters.order_places(spark, d)), ["method"]).filter("rank <= 20")
    n = v.groupBy(F.col("loc_id").alias("id")).agg((F.count_distinct("user_id") / F.count(F.lit(1))).alias("share"))
    return r6(ranked.join(n, "id").groupBy("method").agg(F.avg("share").alias("users_a_visit")), "users_a_visit")


TRAPPED = f"{S.B}, trap AS (SELECT * FROM visits WHERE user_id = 1 ORDER BY trip_id, seq LIMIT 1), trapped AS (SELECT * FROM visits UNION ALL SELECT trap.* FROM trap, range(200))"


@query(f"""WITH h AS MATERIALIZED ({S.hubs(S.graph(source='trapped', base=TRAPPED))}), a AS MATERIALIZED ({S.method(S.graph(source='trapped', base=TRAPPED), 'hits')}),
  top AS (SELECT id AS user_id, score FROM h ORDER BY score DESC, id LIMIT 1), best AS (SELECT id FROM a ORDER BY round(score, 9) DESC, id LIMIT 10),
  seen AS (WITH {TRAPPED} SELECT DISTINCT user_id, loc_id FROM trapped)
  SELECT user_id, round(score, 6) AS hub, (SELECT count(*) FROM seen JOIN best ON loc_id = best.id WHERE seen.user_id = top.user_id) AS places FROM top""")
def hits_concentration(spark, d):
    """One user's 200 more visits to a place capture the un-normalised ranking."""
    v = _visits(spark, d)
    trap = v.filter("user_id = 1").orderBy("trip_id", "seq").limit(1).withColumn("k", F.explode(F.expr("sequence(1, 200)"))).drop("k")
    m = cut(graph.user_location_graph(v.unionByName(trap)), "m")
    r = walks.rank_hits(m, ROUNDS)
    return metrics.hits_concentration(walks.with_rank(r.scores, k=10), r.users, m)


def _raw_cells(spark, d) -> DataFrame:
    """Stays at raw locations, cells of 10 m, with the place that each truly is."""
    v = _stays(spark, d).join(adapters.planted_places(spark, d), "gid")
    return v.withColumn("loc_id", (F.floor(F.col("x") / 10) * 10_000_000 + F.floor(F.col("y") / 10)).cast("long"))


RAW = f"{S.A}, raw AS (SELECT s.*, truth, (floor(x / 10) * 10000000 + floor(y / 10))::BIGINT AS loc_id FROM stays s JOIN truth USING (gid)), vplaces AS (SELECT s.*, truth AS loc_id FROM stays s JOIN truth USING (gid))"


def _hits_ctes(source: str) -> str:
    return f"{RAW}, m AS (SELECT user_id, loc_id, count(*) AS n FROM {source} GROUP BY ALL)"


@query(f"SELECT id, round(score, 6) AS score FROM ({S.method(_hits_ctes('raw'), 'hits')})")
def hits_raw_locations(spark, d):
    """The earlier approach: hubs and authorities over raw locations."""
    return walks.rounded(walks.rank_hits(graph.user_location_graph(_raw_cells(spark, d)), ROUNDS).scores)


@query(f"""WITH a AS MATERIALIZED ({S.method(_hits_ctes('raw'), 'hits')}), b AS MATERIALIZED ({S.method(_hits_ctes('vplaces'), 'hits')}),
  t AS (WITH RECURSIVE {RAW} SELECT loc_id AS id, min(truth) AS truth FROM raw GROUP BY loc_id),
  x AS (SELECT 'raw' AS kind, truth FROM (SELECT id FROM a ORDER BY round(score, 9) DESC, id LIMIT 50) JOIN t USING (id) UNION ALL SELECT 'semantic', id FROM (SELECT id FROM b ORDER BY round(score, 9) DESC, id LIMIT 50))
  SELECT kind, count(*) AS listed, count(DISTINCT truth) AS places FROM x GROUP BY kind""")
def raw_against_semantic(spark, d):
    """Among the first fifty of HITS: how many true places there are, over raw and over semantic locations."""
    cells_, v = _raw_cells(spark, d), _planted_visits(spark, d)
    raw = walks.top_k(walks.rank_hits(graph.user_location_graph(cells_), ROUNDS).scores.withColumn("score", F.round("score", 9)), 50)
    raw = raw.join(cells_.groupBy(F.col("loc_id").alias("id")).agg(F.min("truth").alias("truth")), "id").select(F.lit("raw").alias("kind"), "truth")
    sem = walks.top_k(walks.rank_hits(graph.user_location_graph(v), ROUNDS).scores.withColumn("score", F.round("score", 9)), 50).select(F.lit("semantic").alias("kind"), F.col("id").alias("truth"))
    return raw.unionByName(sem).groupBy("kind").agg(F.count(F.lit(1)).alias("listed"), F.count_distinct("truth").alias("places"))


# --- parameters ----------------------------------------------------------------

VALUES = (0.1, 0.3, 0.5, 0.7, 0.8, 0.9)
PARAMETERS = {"link_prob": ("link", 0.85), "damping": ("damping", 0.85), "visit_weight": ("visit_weight", 0.3), "trip_weight": ("trip_weight", 0.3)}


def _sql_sweep() -> str:
    g, parts = S.graph(source="planted", base=PLANTED), []
    for name, (sql_name, _) in PARAMETERS.items():
        for x in VALUES:
            more = {"visit_weight": 0.3, "trip_weight": 0.3, sql_name: x}
            parts.append(f"(SELECT '{name}={x}' AS method, id, score FROM ({S.with_(S.two_layer(g, **more), 'SELECT id, score FROM ranked')}))")
    return S.quality(" UNION ALL ".join(parts), LABELS)


@query(_sql_sweep())
def parameter_study(spark, d):
    """Quality of the two-layer walk with durations and distances, as each of its four parameters moves alone."""
    hist = planted_world(spark, d)
    m, ut = cut(graph.user_location_graph(hist), "m"), cut(graph.user_trips(hist), "ut")
    settings = {f"{name}={x}": {name: x} for name in PARAMETERS for x in VALUES}
    return quality(spark, d, walks.walk_two_layer_many(m, ut, _coords(spark, d, m), settings, ROUNDS).withColumnRenamed("name", "method"))


# --- forms and variants of the walks ------------------------------------------------


def _spots(spark, d, hist):
    m, ut = _graph(spark, d, hist)
    return m, ut, _coords(spark, d, m)


@query(S.method(S.graph(), "hits", "SELECT id, round(score / sqrt((SELECT sum(score * score) FROM ranked)), 6) AS score FROM ranked"))
def hits_l2(spark, d):
    return walks.rounded(walks.rank_hits(_graph(spark, d)[0], ROUNDS, norm="l2").scores)


ORACLES["two_layer_nested"] = S.nested(S.graph())
ORACLES["two_layer_visits_denominator"] = S.visits_denominator(S.graph())


@query(S.with_(S.two_layer(S.graph(), 1.0, 0.3, far="all"), S.SCORES))
def st_distance_to_all(spark, d):
    """Distances shared among all places, not a user's linked ones."""
    m, ut, p = _spots(spark, d, None)
    return walks.rounded(walks.walk_two_layer_st(m, ut, p, 1.0, 0.3, far="all", rounds=ROUNDS).scores)


@query(f"WITH a AS ({S.with_(S.two_layer(S.graph()), 'SELECT id, score FROM ranked')}), b AS ({S.nested(S.graph(), 'SELECT id, score FROM ranked')}) SELECT round(sum(abs(a.score - b.score)), 6) AS l1, count(*) AS places FROM a JOIN b USING (id)")
def form_gap(spark, d):
    """L1 distance between the collapsed and the nested form."""
    both = user_blocks.two_layer_forms(_visits(spark, d), rounds=ROUNDS)
    return both.agg(F.round(F.sum(F.abs(F.col("collapsed") - F.col("nested"))), 6).alias("l1"), F.count(F.lit(1)).alias("places"))


@query(S.with_(S.two_layer(S.graph()), "SELECT it::BIGINT AS round, round(sum(abs(v - was)), 9) AS residual FROM (SELECT it, v, lag(v) OVER (PARTITION BY id ORDER BY it) AS was FROM walk) WHERE it > 0 GROUP BY it"))
def residual_path(spark, d):
    """What each round of the collapsed walk changes (L1); it shrinks by the damping at least."""
    m, ut = _graph(spark, d)
    r = walks.walk_two_layer(m, ut, rounds=ROUNDS, tol=0.0)
    return spark.createDataFrame([(i, round(x, 9)) for i, x in enumerate(r.residuals, 1)], "round long, residual double")


@query(S.with_(S.two_layer(S.graph()) + """, ins AS (SELECT user_id, src, sum(q) AS q FROM qs GROUP BY ALL), ok AS (SELECT src, min(q) AS lo, max(q) AS hi FROM ins GROUP BY src), vis AS (SELECT loc_id, sum(a) AS a FROM sh GROUP BY loc_id), lnk AS (SELECT src, min(s) AS least FROM linked GROUP BY src)""", "SELECT ids.id, round(vis.a, 9) AS visitors, round(lo, 9) AS least_trip, round(hi, 9) AS most_trip, least > 0 AS links_positive, leak.d > -1e-12 AS leak_ok FROM ids LEFT JOIN vis ON vis.loc_id = ids.id LEFT JOIN ok ON ok.src = ids.id LEFT JOIN lnk ON lnk.src = ids.id LEFT JOIN leak ON leak.src = ids.id"))
def chain_row_sums(spark, d):
    """What makes the collapsed chain a Markov chain, place by place."""
    m, ut = _graph(spark, d)
    m, ut = cut(m, "m"), cut(ut, "ut")
    shares, trips = walks.visitor_shares(m), walks.trip_shares(ut)
    chain, leak = walks.collapsed_chain(shares, trips, _ids(m), m.select("user_id").distinct().count())
    out = walks.chain_row_sums(shares, trips, chain, leak)
    return out.select("id", *(F.round(c, 9).alias(c) for c in ("visitors", "least_trip", "most_trip")), (F.col("least_link") > 0).alias("links_positive"), (F.col("leak") > -1e-12).alias("leak_ok"))


def _joined(name: str):
    """Every walk once with the joins of a cluster, against the SQL of the walk in arrays."""

    def add(f):
        f.__name__ = name + "_joined"
        QUERIES[f.__name__] = f
        ORACLES[f.__name__] = ORACLES[name]
        return f

    return add


@_joined("rank_hits")
def _(spark, d):
    return walks.rounded(walks.rank_hits(_graph(spark, d)[0], ROUNDS, arrays=0).scores)


@_joined("walk_ul_stochastic")
def _(spark, d):
    return walks.rounded(walks.walk_user_location(_graph(spark, d)[0], rounds=ROUNDS, arrays=0).scores)


@_joined("walk_ll")
def _(spark, d):
    m, ut = _graph(spark, d)
    return walks.rounded(walks.walk_location(graph.location_graph(ut), _ids(m), rounds=ROUNDS, arrays=0).scores)


@_joined("two_layer_collapsed")
def _(spark, d):
    m, ut = _graph(spark, d)
    return walks.rounded(walks.walk_two_layer(m, ut, rounds=ROUNDS, arrays=0).scores)


@_joined("st_full")
def _(spark, d):
    m, ut, p = _spots(spark, d, None)
    return walks.rounded(walks.walk_two_layer_st(m, ut, p, rounds=ROUNDS, arrays=0).scores)


@_joined("two_layer_nested")
def _(spark, d):
    m, ut = _graph(spark, d)
    return walks.rounded(walks.walk_two_layer(m, ut, form="nested", rounds=ROUNDS, arrays=0).scores)


@_joined("two_layer_visits_denominator")
def _(spark, d):
    m, ut = _graph(spark, d)
    return walks.rounded(walks.walk_two_layer(m, ut, denominator="visits", rounds=ROUNDS, arrays=0).scores)


# --- the worked example ------------------------------------------------------------

EXAMPLE = ", ".join(f"({u}::BIGINT, {p}::BIGINT, {t}::BIGINT, {i}::BIGINT)" for u, t, seq in adapters.EXAMPLE for i, p in enumerate(seq, 1))
MORE = ", (4, 7, 10, 1), (4, 6, 10, 2)"


def _example(perturbed: bool) -> str:
    return S.graph(source="visits", base=f"visits AS (SELECT user_id, loc_id, trip_id, seq, 3600.0 AS dur_s FROM (VALUES {EXAMPLE}{MORE if perturbed else ''}) t(user_id, loc_id, trip_id, seq)), places AS (SELECT DISTINCT loc_id AS id, 0.0 AS x, 0.0 AS y FROM visits)")


def _example_methods(perturbed: bool) -> dict[str, str]:
    g, long = _example(perturbed), 60
    return {
        "hits": S.method(g, "hits", rounds=long),
        "user_location_stochastic": S.method(g, "user_location", rounds=long),
        "user_location_as_printed": S.printed(g, rounds=long),
        "user_location_location_only": S.location_only(g, rounds=long),
        "location": S.method(g, "location", rounds=long),
        "two_layer": S.method(g, "two_layer", rounds=long),
        "two_layer_nested": S.nested(g, "SELECT id, score FROM ranked", rounds=long),
    }


ORACLES["example_vectors"] = " UNION ALL ".join(f"(SELECT {str(p).lower()} AS perturbed, '{n}' AS method, id, round(score, 4) AS score FROM ({q}))" for p in (False, True) for n, q in _example_methods(p).items())
_MOVED = {"hits": "hits", "user_location": "user_location_stochastic", "user_location_only": "user_location_location_only"}
ORACLES["perturbation_shifts"] = " UNION ALL ".join(
    f"(WITH a AS MATERIALIZED ({_example_methods(False)[q]}), b AS MATERIALIZED ({_example_methods(True)[q]}), x AS (SELECT a.id, a.score AS s1, b.score AS s2, row_number() OVER (ORDER BY round(a.score, 9) DESC, a.id) AS r1, row_number() OVER (ORDER BY round(b.score, 9) DESC, a.id) AS r2 FROM a JOIN b USING (id)) SELECT round(sum(abs(s1 - s2)), 4) AS l1, count(*) FILTER (r1 <> r2) AS moved, '{n}' AS method FROM x)" for n, q in _MOVED.items()
)


# --- queries near points ----------------------------------------------------------------

POINTS = ((505000.0, 6305000.0, ""), (520000.0, 6320000.0, ""), (520000.0, 6320000.0, "a"), (535000.0, 6310000.0, "an"), (510000.0, 6335000.0, "ia"))


@query(f"""WITH {S.ranked("sum(n)")}, pts AS (SELECT * FROM (VALUES {", ".join(f"({i}::BIGINT, {x}::DOUBLE, {y}::DOUBLE, '{w}')" for i, (x, y, w) in enumerate(POINTS))}) t(point, px, py, word)),
  s AS (SELECT point, r.id, sem, sqrt((x - px)**2 + (y - py)**2) AS dist, score / (SELECT max(score) FROM ranked) AS part FROM pts, ranked r JOIN places USING (id) WHERE contains(lower(sem), word)),
  f AS (SELECT *, 0.7 * part + 0.3 * exp(-dist / 2000) AS v FROM s WHERE dist <= 15000)
  SELECT point, id, sem, round(dist, 4) AS dist, round(v, 6) AS score FROM (SELECT *, row_number() OVER (PARTITION BY point ORDER BY round(v, 9) DESC, id) AS r FROM f) WHERE r <= 10""")
def geo_query_points(spark, d):
    """Five points, two of them asked for places of any meaning, three for a word in it."""
    ranking, places, out = cut(walks.rank_by_visits(_graph(spark, d)[0]), "ranking"), adapters.order_places(spark, d), None
    for i, (x, y, word) in enumerate(POINTS):
        one = context.geo_query(ranking, places, x, y, 15000.0, keyword=word or None).select(F.lit(i).cast("long").alias("point"), "id", "sem", F.round("dist", 4).alias("dist"), F.round("score", 6).alias("score"))
        out = one if out is None else out.unionByName(one)
    return out


@query(S.with_(S.A, "SELECT floor(x / 1000)::BIGINT AS cx, floor(y / 1000)::BIGINT AS cy, count(*) AS n FROM tracks GROUP BY ALL"))
def grid_heat_records(spark, d):
    """Where records lie, by squares of a kilometre."""
    return cells.grid_counts(tracks.clean_tracks(adapters.tracks(spark, d), dedupe=False), 1000.0)
