"""Every registered query over the given tables, with its SQL where SQL can say it."""

from __future__ import annotations

from collections.abc import Callable

from pyspark.sql import DataFrame, SparkSession, Window
from pyspark.sql import functions as F

from geosig.functions import geo
from geosig.operators import cells, clustering, context, graph, metrics, refine, tracks, walks
from geosig.plans import sql as S
from geosig.session import cut
from geosig.sources import adapters
from geosig.sources.tables import table
from geosig.streaming import stays as live

QUERIES: dict[str, Callable[[SparkSession, str], DataFrame]] = {}
ORACLES: dict[str, str] = {}
ROUNDS, Q = S.ROUNDS, S.Q


def query(oracle: str | None = None):
    def add(f):
        QUERIES[f.__name__] = f
        if oracle is not None:
            ORACLES[f.__name__] = oracle
        return f

    return add


def r6(df: DataFrame, *columns: str, digits: int = 6) -> DataFrame:
    return df.withColumns({c: F.round(c, digits) for c in columns})


# --- records and stays -------------------------------------------------------


def _stays(spark: SparkSession, d: str) -> DataFrame:
    return tracks.extract_stays_gap(adapters.tracks(spark, d))


def _flat(stays: DataFrame) -> DataFrame:
    return stays.select("gid", "user_id", F.unix_micros("entry_ts").alias("entry_us"), F.unix_micros("exit_ts").alias("exit_us"), "dur_s", "x", "y")


STAY_COLUMNS = "gid, user_id, epoch_us(entry_ts) AS entry_us, epoch_us(exit_ts) AS exit_us, dur_s, x, y"


@query(f"WITH tracks AS ({S.TRACKS}) SELECT gid, user_id, epoch_us(ts) AS us, x, y, speed FROM tracks")
def records(spark, d):
    t = adapters.tracks(spark, d)
    return t.select("gid", "user_id", F.unix_micros("ts").alias("us"), "x", "y", "speed")


BOX = (550000.0, 6320000.0, 554500.0, 6324500.0)


@query(f"WITH t AS ({S.TRACKS}), b AS (SELECT * FROM t WHERE x >= 550000 AND x < 554500 AND y >= 6320000 AND y < 6324500 AND speed <= 300) SELECT gid, user_id, x, y FROM (SELECT *, row_number() OVER (PARTITION BY user_id, ts ORDER BY gid) AS r, (epoch_us(ts) - epoch_us(lag(ts) OVER w)) / 1e6 AS dt, sqrt((x - lag(x) OVER w)**2 + (y - lag(y) OVER w)**2) AS far FROM b WINDOW w AS (PARTITION BY user_id ORDER BY ts, gid)) WHERE r = 1 AND coalesce(far / nullif(dt, 0), 0) <= 300")
def records_clean(spark, d):
    return tracks.clean_tracks(adapters.tracks(spark, d), BOX, 300.0).select("gid", "user_id", "x", "y")


@query(S.with_(S.A, f"SELECT {STAY_COLUMNS} FROM stays"))
def stays_gap(spark, d):
    return _flat(_stays(spark, d))


@query(S.with_(S.A, "SELECT min_by(gid, (ts, gid)) AS gid, user_id, min(epoch_us(ts)) AS entry_us, max(epoch_us(ts)) AS exit_us, (max(epoch_us(ts)) - min(epoch_us(ts))) / 1e6 AS dur_s, count(*) AS n_records FROM (SELECT *, row_number() OVER (PARTITION BY user_id ORDER BY ts, gid) - row_number() OVER (PARTITION BY user_id, speed <= 60 ORDER BY ts, gid) AS run FROM tracks) WHERE speed <= 60 GROUP BY user_id, run HAVING max(epoch_us(ts)) - min(epoch_us(ts)) >= 600000000"))
def stays_speed(spark, d):
    s = tracks.extract_stays_speed(adapters.tracks(spark, d), 60.0, 600.0)
    return s.select("gid", "user_id", F.unix_micros("entry_ts").alias("entry_us"), F.unix_micros("exit_ts").alias("exit_us"), "dur_s", "n_records")


@query()
def stays_anchor(spark, d):
    return _flat(tracks.extract_stays_anchor(adapters.tracks(spark, d), 400.0, 600.0))


def _planted_visits(spark, d):
    return _stays(spark, d).join(adapters.planted_places(spark, d), "gid").select("gid", "user_id", F.col("truth").alias("loc_id"), "entry_ts", "dur_s")


NIGHT = "count(*) FILTER (hour(entry_ts) >= 22 OR hour(entry_ts) < 6)"
HOMES = f"{S.A}, v AS (SELECT s.*, truth AS loc_id FROM stays s JOIN truth USING (gid)), homes AS (SELECT user_id, loc_id FROM v GROUP BY ALL HAVING {NIGHT} >= 2 AND {NIGHT} >= 0.5 * count(*))"


@query(S.with_(HOMES, "SELECT user_id, loc_id FROM homes"))
def home_places(spark, d):
    return tracks.home_places(_planted_visits(spark, d))


@query(S.with_(HOMES, "SELECT gid, user_id, loc_id FROM v WHERE (user_id, loc_id) NOT IN (SELECT (user_id, loc_id) FROM homes)"))
def visits_without_homes(spark, d):
    v = _planted_visits(spark, d)
    return tracks.drop_homes(v, tracks.home_places(v), bridge_removed=True).select("gid", "user_id", "loc_id")


@query(S.with_(HOMES, "SELECT 0::BIGINT AS step, 'records' AS stage, count(*) AS n FROM tracks UNION ALL SELECT 1, 'cleaned', count(*) FROM (SELECT DISTINCT user_id, ts FROM tracks) UNION ALL SELECT 2, 'stays', count(*) FROM stays UNION ALL SELECT 3, 'without_homes', count(*) FROM v WHERE (user_id, loc_id) NOT IN (SELECT (user_id, loc_id) FROM homes)"))
def stay_funnel(spark, d):
    t, v = adapters.tracks(spark, d), _planted_visits(spark, d)
    return tracks.stay_funnel(t, tracks.clean_tracks(t), v, tracks.drop_homes(v, tracks.home_places(v), True))


@query(S.with_(S.A, "SELECT floor(x / 500)::BIGINT AS cx, floor(y / 500)::BIGINT AS cy, count(*) AS n FROM stays GROUP BY ALL"))
def grid_heat(spark, d):
    return cells.grid_counts(_stays(spark, d), 500.0)


# --- clusters and their refinement -----------------------------------------


def _dense(spark, d):
    s = _stays(spark, d)
    return clustering.cluster_density(s).join(s.select("gid", "x", "y"), "gid").select("gid", "x", "y", "cluster")


@query(S.with_(S.DENSE + ", spots AS (SELECT min(gid) AS gid, x, y FROM stays GROUP BY x, y)", "SELECT a, b, round(dist, 6) AS dist FROM near WHERE a < b AND a IN (SELECT gid FROM spots) AND b IN (SELECT gid FROM spots) UNION ALL SELECT p.gid, s.gid, 0.0::DOUBLE FROM stays s JOIN spots p USING (x, y) WHERE s.gid <> p.gid"))
def near_neighbours(spark, d):
    """Pairs of spots, each named by its least stay, and at distance 0 the other stays of a spot: every pair of stays follows."""
    return r6(clustering.near_links(_stays(spark, d), S.EPS), "dist")


@query(S.with_(S.DENSE, "SELECT gid, cluster FROM dense"))
def density_clusters(spark, d):
    return clustering.cluster_density(_stays(spark, d))


@query()
def density_ordering(spark, d):
    return clustering.density_ordering(_stays(spark, d))


def _kmeans_sql() -> str:
    steps = [f"{S.A}, c0 AS (SELECT addr_id AS cluster, x, y FROM gaz)"]
    for i in range(5):
        steps.append(f"a{i} AS (SELECT s.gid, s.x, s.y, min_by(c.cluster, (sqrt((s.x - c.x)**2 + (s.y - c.y)**2), c.cluster)) AS cluster FROM stays s, c{i} c GROUP BY ALL), c{i + 1} AS (SELECT cluster, avg(x) AS x, avg(y) AS y FROM a{i} GROUP BY cluster)")
    return S.with_(", ".join(steps), "SELECT cluster, count(*) AS n, round(avg(x), 3) AS x, round(avg(y), 3) AS y FROM a4 GROUP BY cluster")


@query(_kmeans_sql())
def kmeans_given(spark, d):
    s = _stays(spark, d)
    centres = adapters.gazetteer(spark, d).select(F.col("addr_id").alias("cluster"), "x", "y")
    assigned, _ = clustering.kmeans_given(s, centres, 5)
    return assigned.join(s, "gid").groupBy("cluster").agg(F.count(F.lit(1)).alias("n"), F.round(F.avg("x"), 3).alias("x"), F.round(F.avg("y"), 3).alias("y"))


@query()
def kmeans_random(spark, d):
    return clustering.cluster_kmeans(_stays(spark, d), 200, "random", max_iter=10)


@query(S.with_(S.A, "SELECT s.gid, min_by(g.addr_id, (sqrt((s.x - g.x)**2 + (s.y - g.y)**2), g.addr_id)) AS addr_id, round(min(sqrt((s.x - g.x)**2 + (s.y - g.y)**2)), 6) AS dist FROM stays s LEFT JOIN gaz g ON sqrt((s.x - g.x)**2 + (s.y - g.y)**2) <= 30 GROUP BY s.gid"))
def nearest_address(spark, d):
    return r6(refine.reverse_geocode(_stays(spark, d), adapters.gazetteer(spark, d), 30.0), "dist")


def _known(spark, d, assign):
    g = adapters.gazetteer(spark, d)
    samples = refine.sample_cluster_points(assign, Q)
    return samples.join(refine.lookup_semantics(refine.reverse_geocode(samples, g, 30.0), g).select("gid", "sem"), "gid")


@query(S.with_(S.SAMPLED, "SELECT gid, cluster, sem FROM known"))
def semantics_of_samples(spark, d):
    return _known(spark, d, cut(_dense(spark, d), "dense")).select("gid", "cluster", "sem")


@query(S.with_(S.SPLIT, "SELECT gid, cluster FROM split"))
def split_clusters(spark, d):
    a = cut(_dense(spark, d), "dense")
    return refine.split_clusters(a, cut(_known(spark, d, a), "known")).select("gid", "cluster")


def _features(spark, d):
    a = cut(_dense(spark, d), "dense")
    return a, tuple(cut(f, "features") for f in refine.cluster_features(a, _stays(spark, d), _known(spark, d, a).filter("sem <> 'unknown'")))


@query(S.with_(S.FEATURES, "SELECT cluster, round(x, 4) AS x, round(y, 4) AS y, round(mean_dur, 4) AS mean_dur, round(mean_tod, 4) AS mean_tod, (SELECT count(*) FROM users u WHERE u.cluster = shape.cluster) AS visitors FROM shape"))
def cluster_features(spark, d):
    _, (users, _, shape) = _features(spark, d)
    n = users.groupBy("cluster").agg(F.count(F.lit(1)).alias("visitors"))
    return r6(shape.select("cluster", "x", "y", "mean_dur", "mean_tod").join(n, "cluster"), "x", "y", "mean_dur", "mean_tod", digits=4)


@query(S.with_(S.SIMILAR, "SELECT c1, c2, round(cos_u, 6) AS cos_u, round(cos_s, 6) AS cos_s, round(r_dur, 6) AS r_dur, round(r_tod, 6) AS r_tod, round(cos_u + cos_s + r_dur + r_tod, 6) AS sim FROM sims"))
def cluster_similarity(spark, d):
    _, f = _features(spark, d)
    return r6(refine.cluster_similarity(f, refine.near_pairs(f[2].select("cluster", "x", "y"), 80.0)), "cos_u", "cos_s", "r_dur", "r_tod", "sim")


MERGED = f"{S.SIMILAR}, good AS (SELECT c1, c2 FROM sims WHERE cos_u + cos_s + r_dur + r_tod >= 2.5), both2 AS (SELECT c1, c2 FROM good UNION SELECT c2, c1 FROM good), hop(id, c) AS (SELECT c1, c1 FROM both2 UNION SELECT b.c2, h.c FROM hop h JOIN both2 b ON h.id = b.c1), names AS (SELECT id, min(c) AS c FROM hop GROUP BY id)"


@query(S.with_(MERGED, "SELECT d.gid, coalesce(names.c, d.cluster) AS cluster FROM dense d LEFT JOIN names ON names.id = d.cluster"))
def merged_clusters(spark, d):
    a, f = _features(spark, d)
    sims = refine.cluster_similarity(f, refine.near_pairs(f[2].select("cluster", "x", "y"), 80.0))
    return refine.merge_clusters(a, sims, 2.5).select("gid", "cluster")


@query(S.with_(S.SPLIT, "SELECT s.cluster AS loc_id, round(avg(x), 4) AS x, round(avg(y), 4) AS y, count(*) AS n_stays FROM split s JOIN stays USING (gid) GROUP BY s.cluster"))
def locations(spark, d):
    a = cut(_dense(spark, d), "dense")
    known = cut(_known(spark, d, a), "known")
    parts = cut(refine.split_clusters(a, known), "split")
    sems = parts.select("gid", "cluster").join(known.select("gid", "sem"), "gid")
    return r6(refine.build_locations(parts, sems).select("loc_id", "x", "y", "n_stays"), "x", "y", digits=4)


@query()
def refined_locations(spark, d):
    s, g = _stays(spark, d), adapters.gazetteer(spark, d)
    return refine.refine_locations(cut(_dense(spark, d), "dense"), s, g, q=5, th=2.5).select("gid", "cluster")


@query(S.with_(S.DENSE, f"SELECT sum(least(n, {Q}))::BIGINT AS calls FROM (SELECT count(*) AS n FROM dense GROUP BY cluster)"))
def geocode_calls(spark, d):
    return refine.geocode_calls(clustering.cluster_density(_stays(spark, d)), Q)


TABLE = f"{S.DENSE}, t AS (SELECT cluster, truth, count(*) AS n FROM dense JOIN truth USING (gid) GROUP BY ALL)"


def _table(spark, d):
    return metrics.contingency(clustering.cluster_density(_stays(spark, d)), adapters.planted_places(spark, d)).persist()


@query(S.with_(TABLE, "SELECT round(sum(m)::DOUBLE / sum(n), 6) AS purity FROM (SELECT max(n) AS m, sum(n) AS n FROM t GROUP BY cluster)"))
def purity(spark, d):
    return r6(metrics.purity(_table(spark, d)), "purity")


@query(S.with_(TABLE, "SELECT round(sum(-n * log2(p)) / sum(n), 6) AS entropy FROM (SELECT n, n / sum(n) OVER (PARTITION BY cluster) AS p FROM t)"))
def entropy(spark, d):
    return r6(metrics.cluster_entropy(_table(spark, d)), "entropy")


@query(S.with_(TABLE, "SELECT round((hc + ht - hj) / ((hc + ht) / 2), 6) AS nmi FROM (SELECT -sum(p * ln(p)) AS hc FROM (SELECT sum(n) / (SELECT sum(n) FROM t) AS p FROM t GROUP BY cluster)), (SELECT -sum(p * ln(p)) AS ht FROM (SELECT sum(n) / (SELECT sum(n) FROM t) AS p FROM t GROUP BY truth)), (SELECT -sum(p * ln(p)) AS hj FROM (SELECT n / (SELECT sum(n) FROM t) AS p FROM t))"))
def nmi(spark, d):
    return r6(metrics.nmi(_table(spark, d)), "nmi")


def _quality(spark, d, base, name):
    """A base clustering and its refinement with two to five samples, against the planted places."""
    s, g, truth = cut(_stays(spark, d), "stays"), adapters.gazetteer(spark, d), cut(adapters.planted_places(spark, d), "truth")
    base = cut(base.join(s.select("gid", "x", "y"), "gid").select("gid", "x", "y", "cluster"), "base")
    out = None
    for q in (0, 2, 3, 4, 5):
        a = base if not q else refine.refine_locations(base, s, g, q=q, th=2.5)
        t = metrics.contingency(a, truth).persist()
        n = t.agg(F.count_distinct("cluster").alias("clusters"))
        one = metrics.purity(t).crossJoin(metrics.cluster_entropy(t)).crossJoin(metrics.nmi(t)).crossJoin(n).select(F.lit(name).alias("base"), F.lit(q).cast("long").alias("samples"), F.round("purity", 4).alias("purity"), F.round("entropy", 4).alias("entropy"), F.round("nmi", 4).alias("nmi"), "clusters")
        out = one if out is None else out.unionByName(one)
    return out


@query()
def workload_density_refined(spark, d):
    return _quality(spark, d, clustering.cluster_density(_stays(spark, d)), "density")


@query()
def workload_kmeans_refined(spark, d):
    k = _stays(spark, d).join(adapters.planted_places(spark, d), "gid").select("truth").distinct().count()
    return _quality(spark, d, clustering.cluster_kmeans(_stays(spark, d), max(k, 2), "random", max_iter=10), "kmeans")


# --- histories and graphs --------------------------------------------------


def _visits(spark, d):
    return adapters.order_visits(spark, d)


@query(S.with_(f"{S.A}, v AS (SELECT s.*, truth AS loc_id FROM stays s JOIN truth USING (gid)), g AS (SELECT *, (epoch_us(entry_ts) - epoch_us(lag(entry_ts) OVER w)) / 1e6 - lag(dur_s) OVER w > 86400 AS cutoff FROM v WINDOW w AS (PARTITION BY user_id ORDER BY entry_ts, gid)), t AS (SELECT *, sum(CASE WHEN cutoff THEN 1 ELSE 0 END) OVER (PARTITION BY user_id ORDER BY entry_ts, gid) AS trip FROM g)", "SELECT user_id, trip::BIGINT AS trip_id, row_number() OVER (PARTITION BY user_id, trip ORDER BY entry_ts, gid) AS seq, loc_id FROM t"))
def histories_events(spark, d):
    return graph.location_histories(_planted_visits(spark, d), trip_gap_s=86400).select("user_id", "trip_id", "seq", "loc_id")


@query(S.with_(S.B, "SELECT user_id, trip_id, seq, loc_id, dur_s FROM visits"))
def histories_orders(spark, d):
    return _visits(spark, d).select("user_id", "trip_id", "seq", "loc_id", "dur_s")


@query(S.with_(S.graph(), "SELECT * FROM m"))
def visit_matrix(spark, d):
    return graph.user_location_graph(_visits(spark, d))


@query(S.with_(S.graph(), "SELECT * FROM ut"))
def user_trip_matrix(spark, d):
    return graph.user_trips(_visits(spark, d))


@query(S.with_(S.graph(), "SELECT src, dst, n::BIGINT AS n FROM c"))
def trip_matrix(spark, d):
    return graph.location_graph(graph.user_trips(_visits(spark, d)))


@query(S.with_(S.graph(), "SELECT user_id, " + ", ".join(f'coalesce(sum(n) FILTER (loc_id = {k}), 0)::BIGINT AS "{k}"' for k in range(1, 8)) + " FROM m WHERE loc_id BETWEEN 1 AND 7 GROUP BY user_id"))
def example_matrix(spark, d):
    """Visits of users to seven places as a matrix, of the users that were at one of them."""
    m = graph.user_location_graph(_visits(spark, d)).filter("loc_id between 1 and 7")
    return graph.as_matrix(m, "user_id", "loc_id", "n", list(range(1, 8)))


@query(S.with_(S.B, "SELECT user_id, trip_id, list(loc_id ORDER BY seq)::VARCHAR AS places FROM visits GROUP BY ALL"))
def history_arrays(spark, d):
    h = graph.history_arrays(_visits(spark, d))
    return h.select("user_id", "trip_id", F.concat(F.lit("["), F.array_join(F.transform("places", lambda x: x.cast("string")), ", "), F.lit("]")).alias("places"))


# --- rankings ------------------------------------------------------------------


def _graph(spark, d, hist=None):
    hist = _visits(spark, d) if hist is None else hist
    return graph.user_location_graph(hist), graph.user_trips(hist)


def _ids(m):
    return m.select(F.col("loc_id").alias("id")).distinct()


def _coords(spark, d, m):
    return _ids(m).join(adapters.order_places(spark, d).select(F.col("loc_id").alias("id"), "x", "y"), "id")


@query(S.with_(S.ranked("sum(n)"), S.SCORES))
def rank_visits(spark, d):
    return walks.rounded(walks.rank_by_visits(_graph(spark, d)[0]))


@query(S.with_(S.ranked("sum(dur_s)"), S.SCORES))
def rank_durations(spark, d):
    return walks.rounded(walks.rank_by_durations(_graph(spark, d)[0]))


HITS = S.hits(S.graph(), "SELECT id, round(score / (SELECT sum(score) FROM ranked), 6) AS score FROM ranked")


@query(HITS)
def rank_hits(spark, d):
    return walks.rounded(walks.rank_hits(_graph(spark, d)[0], ROUNDS).scores)


@query(S.ul(S.graph()))
def walk_ul_stochastic(spark, d):
    return walks.rounded(walks.walk_user_location(_graph(spark, d)[0], rounds=ROUNDS).scores)


@query(S.ul(S.graph(), "(0.85 * s + 0.15 / (SELECT mm FROM sizes)) / (0.85 + 0.15 * (SELECT nn / mm FROM sizes))", "(0.85 * s + 0.15 / (SELECT nn FROM sizes)) / (0.85 + 0.15 * (SELECT mm / nn FROM sizes))"))
def walk_ul_as_printed(spark, d):
    return walks.rounded(walks.walk_user_location(_graph(spark, d)[0], rounds=ROUNDS, teleport="as_printed").scores)


@query(S.ul(S.graph(), user="s"))
def walk_ul_location_only(spark, d):
    return walks.rounded(walks.walk_user_location(_graph(spark, d)[0], rounds=ROUNDS, teleport="location_only").scores)


@query(S.with_(S.location_chain(S.graph()), S.SCORES))
def walk_ll(spark, d):
    m, ut = _graph(spark, d)
    return walks.rounded(walks.walk_location(graph.location_graph(ut), _ids(m), rounds=ROUNDS).scores)


@query(S.with_(S.location_chain(S.graph(), "one"), S.SCORES))
def walk_ll_unweighted(spark, d):
    m, ut = _graph(spark, d)
    return walks.rounded(walks.walk_location(graph.location_graph(ut), _ids(m), weighted=False, rounds=ROUNDS).scores)


@query(S.with_(S.two_layer(S.graph()), S.SCORES))
def two_layer_collapsed(spark, d):
    m, ut = _graph(spark, d)
    return walks.rounded(walks.walk_two_layer(m, ut, rounds=ROUNDS).scores)


@query()
def two_layer_nested(spark, d):
    m, ut = _graph(spark, d)
    return walks.rounded(walks.walk_two_layer(m, ut, form="nested", rounds=ROUNDS).scores)


@query()
def two_layer_visits_denominator(spark, d):
    m, ut = _graph(spark, d)
    return walks.rounded(walks.walk_two_layer(m, ut, denominator="visits", rounds=ROUNDS).scores)


@query(S.with_(S.two_layer(S.graph(), 0.3, 1.0), S.SCORES))
def st_duration_only(spark, d):
    m, ut = _graph(spark, d)
    return walks.rounded(walks.walk_two_layer_st(m, ut, _coords(spark, d, m), 0.3, 1.0, rounds=ROUNDS).scores)


@query(S.with_(S.two_layer(S.graph(), 1.0, 0.3), S.SCORES))
def st_distance_only(spark, d):
    m, ut = _graph(spark, d)
    return walks.rounded(walks.walk_two_layer_st(m, ut, _coords(spark, d, m), 1.0, 0.3, rounds=ROUNDS).scores)


def _st(spark, d):
    m, ut = _graph(spark, d)
    return walks.walk_two_layer_st(m, ut, _coords(spark, d, m), rounds=ROUNDS).scores


@query(S.with_(S.two_layer(S.graph(), 0.3, 0.3), S.SCORES))
def st_full(spark, d):
    return walks.rounded(_st(spark, d))


@query(S.with_(S.two_layer(S.graph(), 0.3, 0.3), f"{S.SCORES} ORDER BY round(score, 9) DESC, id LIMIT 10"))
def st_full_top10(spark, d):
    return walks.rounded(walks.top_k(_st(spark, d).withColumn("score", F.round("score", 9)), 10))


def _all_rankings(spark, d, hist=None):
    hist = _visits(spark, d) if hist is None else hist
    hist = cut(hist, "hist")
    return {x: walks.with_rank(context.rank(hist, x, adapters.order_places(spark, d), ROUNDS)) for x in context.METHODS}


@query()
def perturbation_shifts(spark, d):
    """How far one more trip of one user moves each ranking of the worked example."""
    out = None
    for name, f in {"hits": lambda m: walks.rank_hits(m, 60).scores, "user_location": lambda m: walks.walk_user_location(m, rounds=60).scores, "user_location_only": lambda m: walks.walk_user_location(m, rounds=60, teleport="location_only").scores}.items():
        a, b = (walks.with_rank(f(graph.user_location_graph(adapters.example_visits(spark, p)))) for p in (False, True))
        one = r6(metrics.perturbation_shift(a, b), "l1", digits=4).withColumn("method", F.lit(name))
        out = one if out is None else out.unionByName(one)
    return out


# --- data sets and contexts ------------------------------------------------


def _region(spark, d):
    return _visits(spark, d).join(adapters.order_places(spark, d).filter("n_regionkey = 1").select("loc_id"), "loc_id", "left_semi")


IN_REGION = "loc_id IN (SELECT id FROM places WHERE n_regionkey = 1)"


@query(S.ul(S.graph(IN_REGION)))
def data1_region(spark, d):
    return walks.rounded(walks.walk_user_location(_graph(spark, d, _region(spark, d))[0], rounds=ROUNDS).scores)


@query(S.with_(S.A, "SELECT truth AS loc_id, count(*) AS n FROM stays JOIN truth USING (gid) WHERE x >= 550000 - 50 AND x < 554500 AND y < 6324500 GROUP BY ALL"))
def data1_town(spark, d):
    s = tracks.extract_stays_gap(adapters.tracks(spark, d)).filter((F.col("x") >= 550000 - 50) & (F.col("x") < 554500) & (F.col("y") < 6324500))
    return s.join(adapters.planted_places(spark, d), "gid").groupBy(F.col("truth").alias("loc_id")).agg(F.count(F.lit(1)).alias("n"))


@query(S.with_(S.A, "SELECT truth AS loc_id, count(DISTINCT user_id) AS users FROM stays JOIN truth USING (gid) GROUP BY truth HAVING count(DISTINCT user_id) >= 5"))
def data2_five_users(spark, d):
    m = graph.user_location_graph(_planted_visits(spark, d))
    return graph.visited_by_at_least(m, 5).groupBy("loc_id").agg(F.count(F.lit(1)).alias("users"))


CAPPED = S.graph().replace("m AS (SELECT user_id, loc_id, count(*) AS n,", "m AS (SELECT user_id, loc_id, least(count(*), 2) AS n,")


@query(S.hits(CAPPED, "SELECT id, round(score / (SELECT sum(score) FROM ranked), 6) AS score FROM ranked"))
def data3_capped(spark, d):
    return walks.rounded(walks.rank_hits(graph.cap_visits(_graph(spark, d)[0], 2), ROUNDS).scores)


@query(S.ul(S.graph("user_id IN (SELECT c_custkey FROM customer WHERE c_mktsegment = 'BUILDING')")))
def context_segment(spark, d):
    users = adapters.user_groups(spark, d).filter("segment = 'BUILDING'")
    return walks.rounded(context.rank(context.in_context(_visits(spark, d), users), "user_location", rounds=ROUNDS))


@query(S.with_(S.A, "SELECT truth AS id, count(*)::DOUBLE AS score FROM stays JOIN truth USING (gid) WHERE hour(entry_ts) >= 22 OR hour(entry_ts) < 6 GROUP BY truth"))
def context_night(spark, d):
    v = context.in_context(_planted_visits(spark, d), hours=(22, 6))
    return walks.rank_by_visits(graph.user_location_graph(v))


@query(S.with_(S.graph("entry_ts >= TIMESTAMP '1998-01-01' AND entry_ts < TIMESTAMP '1999-01-01'"), "SELECT loc_id AS id, sum(n)::DOUBLE AS score FROM m GROUP BY loc_id"))
def context_period(spark, d):
    v = context.in_context(_visits(spark, d), period=("1998-01-01", "1999-01-01"))
    return context.rank(v, "visits")


@query(S.with_(S.ranked("sum(n)"), "SELECT id, sem, round(dist, 4) AS dist, round(s, 6) AS score FROM (SELECT r.id, sem, sqrt((x - 520000)**2 + (y - 6320000)**2) AS dist, 0.7 * score / (SELECT max(score) FROM ranked) + 0.3 * exp(-sqrt((x - 520000)**2 + (y - 6320000)**2) / 2000) AS s FROM ranked r JOIN places USING (id)) WHERE dist <= 15000 ORDER BY round(s, 9) DESC, id LIMIT 10"))
def geo_query(spark, d):
    out = context.geo_query(walks.rank_by_visits(_graph(spark, d)[0]), adapters.order_places(spark, d), 520000.0, 6320000.0, 15000.0)
    return out.select("id", "sem", F.round("dist", 4).alias("dist"), F.round("score", 6).alias("score"))


# --- ranking quality -------------------------------------------------------------


def _skewed(spark, d):
    li = table(spark, d, "lineitem").filter("(l_orderkey * 7919 + l_partkey * 104729 + l_linenumber * 31) % 1000 < 1000.0D / (1 + l_suppkey % 50)")
    o = table(spark, d, "orders").select("o_orderkey", "o_custkey")
    order = Window.partitionBy("l_orderkey").orderBy("l_shipdate", "l_linenumber", "l_partkey", "l_suppkey", "l_quantity", "l_extendedprice")
    return li.join(o, li.l_orderkey == o.o_orderkey).select(F.col("o_custkey").alias("user_id"), F.col("l_suppkey").alias("loc_id"), F.col("l_orderkey").alias("trip_id"), F.row_number().over(order).cast("long").alias("seq"), F.col("l_shipdate").cast("timestamp").alias("entry_ts"), (F.col("l_quantity") * 3600).alias("dur_s"))


def planted_labels(spark, d):
    k = F.col("s_suppkey") % 50
    return table(spark, d, "supplier").select(F.col("s_suppkey").alias("loc_id"), F.when(k < 3, 2.0).when(k < 10, 1.0).when(k < 25, 0.0).otherwise(-1.0).alias("label"))


def _visit_rank(spark, d):
    return walks.with_rank(walks.rank_by_visits(graph.user_location_graph(_skewed(spark, d))))


@query(S.with_(S.SKEW, "SELECT count(*) FILTER (good AND rank <= 20) / 20 AS value FROM j"))
def precision_at_20(spark, d):
    return metrics.precision_at(_visit_rank(spark, d), planted_labels(spark, d), 20)


@query(S.with_(S.SKEW, "SELECT count(*) FILTER (good AND rank <= 50) / 50 AS value FROM j"))
def precision_at_50(spark, d):
    return metrics.precision_at(_visit_rank(spark, d), planted_labels(spark, d), 50)


@query(S.with_(S.SKEW, "SELECT round(sum(h / rank) / (SELECT count(*) FROM labels2 WHERE label > 1.5), 6) AS value FROM (SELECT rank, row_number() OVER (ORDER BY rank) AS h FROM j WHERE good)"))
def average_precision(spark, d):
    return r6(metrics.average_precision(_visit_rank(spark, d), planted_labels(spark, d)), "value")


@query(S.with_(S.SKEW, "SELECT round((SELECT sum((coalesce(label, -2) + 2) / log2(rank + 1)) FROM j WHERE rank <= 20) / (SELECT sum((label + 2) / log2(r + 1)) FROM (SELECT label, row_number() OVER (ORDER BY label DESC, loc_id) AS r FROM labels2) WHERE r <= 20), 6) AS value"))
def ndcg_20(spark, d):
    return r6(metrics.ndcg_at(_visit_rank(spark, d), planted_labels(spark, d), 20), "value")


@query(S.with_(S.SKEW, "SELECT round((SELECT sum((2 ** (coalesce(label, -2) + 2) - 1) / log2(rank + 1)) FROM j WHERE rank <= 50) / (SELECT sum((2 ** (label + 2) - 1) / log2(r + 1)) FROM (SELECT label, row_number() OVER (ORDER BY label DESC, loc_id) AS r FROM labels2) WHERE r <= 50), 6) AS value"))
def ndcg_50_exp(spark, d):
    return r6(metrics.ndcg_at(_visit_rank(spark, d), planted_labels(spark, d), 50, "exp"), "value")


def _held_scores(spark, d):
    o = table(spark, d, "orders").select("o_orderkey", F.year("o_orderdate").alias("annotator")).filter("annotator between 1998 and 2001")
    v = _visits(spark, d).join(o, F.col("trip_id") == F.col("o_orderkey")).groupBy("loc_id", "annotator").agg(F.count_distinct("user_id").alias("u"))
    return v.select("loc_id", "annotator", (F.ntile(5).over(Window.partitionBy("annotator").orderBy("u", "loc_id")) - 3).alias("score"))


@query(S.with_(S.HELD, "SELECT loc_id, avg(score) AS label, round(coalesce(stddev_pop(score), 0), 6) AS spread FROM scores GROUP BY loc_id"))
def label_average(spark, d):
    return r6(metrics.average_labels(_held_scores(spark, d)), "spread")


@query(S.with_(S.graph(), "SELECT loc_id AS id FROM (SELECT loc_id, row_number() OVER (ORDER BY sum(n) DESC, loc_id) AS r1, row_number() OVER (ORDER BY sum(dur_s) DESC, loc_id) AS r2 FROM m GROUP BY loc_id) WHERE r1 <= 50 OR r2 <= 50"))
def annotation_pool(spark, d):
    m = _graph(spark, d)[0].persist()
    return metrics.pool_top([walks.with_rank(walks.rank_by_visits(m)), walks.with_rank(walks.rank_by_durations(m))], 50)


# --- relational pieces around the methods ----------------------------------


@query(S.with_(S.A, "SELECT s.gid, (SELECT p.gid FROM stays p WHERE p.user_id = s.user_id AND p.entry_ts < s.entry_ts ORDER BY p.entry_ts DESC, p.gid DESC LIMIT 1) AS before FROM stays s"))
def asof_previous_stay(spark, d):
    w = Window.partitionBy("user_id").orderBy(F.unix_micros("entry_ts")).rangeBetween(Window.unboundedPreceding, -1)
    return _stays(spark, d).select("gid", F.max(F.struct("entry_ts", "gid")).over(w)["gid"].alias("before"))


@query(S.with_(f"{S.A}, v AS (SELECT s.*, truth AS loc_id FROM stays s JOIN truth USING (gid))", "SELECT a.loc_id, count(*) AS n FROM v a JOIN v b ON a.loc_id = b.loc_id AND a.user_id < b.user_id AND a.entry_ts < b.exit_ts AND b.entry_ts < a.exit_ts GROUP BY a.loc_id"))
def covisits(spark, d):
    """Pairs of users at one place at one time: day buckets, then the overlap itself."""
    v = _planted_visits(spark, d).withColumn("a", F.unix_micros("entry_ts")).withColumn("b", (F.col("a") + F.col("dur_s") * 1e6).cast("long"))
    day = 86_400_000_000
    v = v.withColumn("day", F.explode(F.sequence(F.expr(f"a div {day}"), F.expr(f"b div {day}"))))
    x, y = v.select("loc_id", "day", "user_id", "gid", "a", "b"), v.select("loc_id", "day", F.col("user_id").alias("u2"), F.col("gid").alias("g2"), F.col("a").alias("a2"), F.col("b").alias("b2"))
    first = F.expr(f"greatest(a, a2) div {day}")  # one bucket of each pair counts
    return x.join(y, ["loc_id", "day"]).filter((F.col("user_id") < F.col("u2")) & (F.col("a") < F.col("b2")) & (F.col("a2") < F.col("b")) & (F.col("day") == first)).groupBy("loc_id").agg(F.count(F.lit(1)).alias("n"))


@query(S.with_(f"{S.B}, v AS (SELECT sem, n_regionkey, loc_id FROM visits JOIN places ON loc_id = id)", "SELECT n_regionkey, sem, count(*) AS n, grouping(n_regionkey, sem) AS g FROM v GROUP BY ROLLUP (n_regionkey, sem)"))
def rollup_region(spark, d):
    v = _visits(spark, d).join(adapters.order_places(spark, d), "loc_id")
    return v.rollup("n_regionkey", "sem").agg(F.count(F.lit(1)).alias("n"), F.grouping_id().alias("g"))


@query(S.with_(S.B, "SELECT c_mktsegment AS segment, year(entry_ts) AS y, count(*) AS n FROM visits JOIN customer ON user_id = c_custkey GROUP BY CUBE (c_mktsegment, year(entry_ts))"))
def cube_segment_year(spark, d):
    v = _visits(spark, d).join(adapters.user_groups(spark, d), "user_id").withColumn("y", F.year("entry_ts").cast("long"))
    return v.cube("segment", "y").agg(F.count(F.lit(1)).alias("n"))


@query(S.with_(f"{S.A}, v AS (SELECT s.*, truth AS loc_id FROM stays s JOIN truth USING (gid))", "SELECT gid, count(*) OVER (PARTITION BY loc_id ORDER BY epoch_us(entry_ts) RANGE BETWEEN 604800000000 PRECEDING AND CURRENT ROW) AS last7 FROM v"))
def window_7day(spark, d):
    w = Window.partitionBy("loc_id").orderBy(F.unix_micros("entry_ts")).rangeBetween(-604_800_000_000, 0)
    return _planted_visits(spark, d).select("gid", F.count(F.lit(1)).over(w).alias("last7"))


@query(S.with_(S.A, "SELECT user_id, min(epoch_us(ts)) AS start_us, count(*) AS n FROM (SELECT *, sum(CASE WHEN gap THEN 1 ELSE 0 END) OVER (PARTITION BY user_id ORDER BY ts, gid) AS s FROM (SELECT *, epoch_us(ts) - epoch_us(lag(ts) OVER (PARTITION BY user_id ORDER BY ts, gid)) >= 7200000000 AS gap FROM tracks)) GROUP BY user_id, s"))
def sessions(spark, d):
    s = adapters.tracks(spark, d).groupBy("user_id", F.session_window("ts", "2 hours")).agg(F.count(F.lit(1)).alias("n"))
    return s.select("user_id", F.unix_micros("session_window.start").alias("start_us"), "n")


@query(S.with_(f"{S.graph()}, t1 AS (SELECT loc_id FROM m GROUP BY loc_id ORDER BY sum(n) DESC, loc_id LIMIT 20), t2 AS (SELECT loc_id FROM m GROUP BY loc_id ORDER BY sum(dur_s) DESC, loc_id LIMIT 20)", "SELECT (SELECT count(*) FROM (SELECT * FROM t1 INTERSECT SELECT * FROM t2)) AS common, (SELECT count(*) FROM (SELECT * FROM t1 EXCEPT SELECT * FROM t2)) AS only_visits"))
def set_overlap(spark, d):
    m = _graph(spark, d)[0].persist()
    a, b = walks.top_k(walks.rank_by_visits(m), 20).select("id"), walks.top_k(walks.rank_by_durations(m), 20).select("id")
    return a.intersect(b).agg(F.count(F.lit(1)).alias("common")).crossJoin(a.exceptAll(b).agg(F.count(F.lit(1)).alias("only_visits")))


@query("SELECT a.vec_id, b.label, round(list_cosine_similarity(a.embedding::DOUBLE[], b.embedding::DOUBLE[]), 5) AS sim FROM embeddings a JOIN embeddings b ON b.vec_id = a.vec_id + 1")
def vector_cosine(spark, d):
    e = table(spark, d, "embeddings")
    nxt = e.select((F.col("vec_id") - 1).alias("vec_id"), F.col("embedding").alias("other"), "label")
    return e.select("vec_id", "embedding").join(nxt, "vec_id").select("vec_id", "label", F.round(geo.cosine(F.col("embedding"), F.col("other")), 5).alias("sim"))


@query("SELECT event_type, json_extract_string(props, '$.k')::INT AS k, count(*) AS n FROM events GROUP BY ALL")
def json_props(spark, d):
    e = table(spark, d, "events").select("event_type", F.from_json("props", "k int").alias("p"))
    return e.groupBy("event_type", F.col("p.k").alias("k")).agg(F.count(F.lit(1)).alias("n"))


@query("SELECT role AS src, nxt AS dst, count(*) AS n FROM (SELECT role, lead(role) OVER (PARTITION BY conv_id ORDER BY turn, role, text) AS nxt FROM conversations) WHERE nxt IS NOT NULL GROUP BY ALL")
def turn_transitions(spark, d):
    w = Window.partitionBy("conv_id").orderBy("turn", "role", "text")
    c = table(spark, d, "conversations").select(F.col("role").alias("src"), F.lead("role").over(w).alias("dst"))
    return c.filter("dst is not null").groupBy("src", "dst").agg(F.count(F.lit(1)).alias("n"))


@query(S.with_(S.B, "SELECT loc_id, count(DISTINCT user_id) AS users, true AS near FROM visits GROUP BY loc_id"))
def approx_visitors(spark, d):
    """Distinct visitors, and whether a mergeable sketch comes within 5 % (and two) of them."""
    v = _visits(spark, d).groupBy("loc_id").agg(F.count_distinct("user_id").alias("users"), F.hll_sketch_estimate(F.hll_sketch_agg("user_id")).alias("sketch"))
    return v.select("loc_id", "users", (F.abs(F.col("sketch") - F.col("users")) <= 0.05 * F.col("users") + 2).alias("near"))


# --- streaming ---------------------------------------------------------------------


def _event_files(spark, d):
    """The records as files in time order, so that a stream meets them as they happened."""
    from geosig.session import scratch

    path, t = scratch(spark, "records"), adapters.tracks(spark, d)
    t.repartitionByRange(3, "ts").write.parquet(path)
    return live.record_stream(spark, path, t.schema, 10)


@query(S.with_(S.A, "SELECT gid, user_id, epoch_us(entry_ts) AS entry_us, dur_s, x, y FROM stays"))
def stream_stays(spark, d):
    return live.run_to_table(live.stream_stays(_event_files(spark, d), watermark="60 days"), "stream-stays")


@query(S.with_(S.A, "SELECT epoch_us(date_trunc('day', entry_ts)) AS day_us, count(*) AS n, round(sum(dur_s), 3) AS dur_s FROM stays GROUP BY ALL"))
def stream_windows(spark, d):
    """Stays a day, from a stream of stays."""
    from geosig.session import scratch

    path, s = scratch(spark, "stays"), _stays(spark, d).withColumnRenamed("entry_ts", "ts")
    s.repartitionByRange(3, "ts").write.parquet(path)
    stream = live.record_stream(spark, path, s.schema, 1)
    windows = live.visit_windows(stream.withWatermark("ts", "1 day")).select(F.unix_micros("w.start").alias("day_us"), "n", F.round("dur_s", 3).alias("dur_s"))
    return live.run_complete(windows, "day-windows")


RECENT = "a.user_id = b.user_id AND b.ts >= a.ts AND b.ts <= a.ts + INTERVAL 6 HOUR"


@query(f"SELECT a.event_id AS click, b.event_id AS purchase, a.user_id FROM events a JOIN events b ON {RECENT} AND a.event_type = 'click' AND b.event_type = 'purchase'")
def stream_interval_join(spark, d):
    """Two streams: each click with the purchases of its user in the six hours after it."""
    from geosig.session import scratch

    e = table(spark, d, "events").select("event_id", F.col("ts").cast("timestamp").alias("ts"), "user_id", "event_type")
    sides = []
    for kind, name in (("click", "a"), ("purchase", "b")):
        path, one = scratch(spark, kind), e.filter(F.col("event_type") == kind).drop("event_type")
        one.repartitionByRange(2, "ts").write.parquet(path)
        sides.append(live.record_stream(spark, path, one.schema, 5).withWatermark("ts", "60 days").alias(name))
    return live.run_to_table(live.interval_join(*sides, "6 hours").select(F.col("a.event_id").alias("click"), F.col("b.event_id").alias("purchase"), "a.user_id"), "click-purchase")


@query(f"WITH tracks AS ({S.TRACKS}) SELECT gid, user_id, epoch_us(ts) AS us FROM tracks")
def stream_dedup(spark, d):
    """Records that arrive twice, once kept: state is given up behind the watermark."""
    from geosig.session import scratch

    path, t = scratch(spark, "twice"), adapters.tracks(spark, d)
    t.unionByName(t).repartitionByRange(3, "ts").write.parquet(path)
    once = live.record_stream(spark, path, t.schema, 10).withWatermark("ts", "60 days").dropDuplicatesWithinWatermark(["gid"])
    return live.run_to_table(once.select("gid", "user_id", F.unix_micros("ts").alias("us")), "once")


@query(S.with_(S.A, "SELECT user_id, round(exp(avg(ln(dur_s))), 4) AS geometric, round(count(*) / sum(1 / dur_s), 4) AS harmonic FROM stays GROUP BY user_id"))
def udaf_mean_stay(spark, d):
    """Geometric and harmonic mean stay by grouped-aggregate functions."""
    geometric, harmonic = geo.mean_functions()
    return r6(_stays(spark, d).groupBy("user_id").agg(geometric("dur_s").alias("geometric"), harmonic("dur_s").alias("harmonic")), "geometric", "harmonic", digits=4)


@query(S.with_(S.graph(), "SELECT user_id, count(*) AS places, sum(n)::BIGINT AS visits FROM m GROUP BY user_id"))
def bucketed_sink(spark, d):
    """The visit graph as a table bucketed by user, read back: grouping by user needs no shuffle."""
    from geosig.sources.tables import save_bucketed

    return save_bucketed(_graph(spark, d)[0], "user_id", 8).groupBy("user_id").agg(F.count(F.lit(1)).alias("places"), F.sum("n").alias("visits"))


DENSE3 = S.DENSE.split(", reached(id, c)")[0] + """, cores AS (SELECT a AS id FROM near GROUP BY a HAVING count(*) + 1 >= 3), linked AS (SELECT a, b FROM near WHERE a IN (SELECT id FROM cores) AND b IN (SELECT id FROM cores)),
  hop(id, c) AS (SELECT id, id FROM cores UNION SELECT l.b, hop.c FROM hop JOIN linked l ON l.a = hop.id), named AS (SELECT id, min(c) AS c FROM hop GROUP BY id)"""


@query(S.with_(DENSE3, "SELECT id AS gid, c AS cluster FROM named UNION ALL SELECT a, min_by(c, (dist, b)) FROM near JOIN named ON named.id = b WHERE a NOT IN (SELECT id FROM cores) GROUP BY a"))
def density_three_points(spark, d):
    return clustering.cluster_density(_stays(spark, d), min_pts=3)


@query(S.with_(S.A, "SELECT gid, floor(x / 500)::BIGINT + i AS cx, floor(y / 500)::BIGINT + j AS cy FROM stays, range(-1, 2) a(i), range(-1, 2) b(j)"))
def udtf_cells(spark, d):
    geo.register(spark)
    _stays(spark, d).createOrReplaceTempView("gs_stays")
    return spark.sql("SELECT gid, c.cx, c.cy FROM gs_stays, LATERAL gs_cells(x, y, 500.0D) c")


@query("SELECT s_suppkey AS id, round(2 * 6371008.8 * asin(sqrt(sin(radians(s_suppkey % 90 - 57.0) / 2) ** 2 + cos(radians(57.0)) * cos(radians(s_suppkey % 90)) * sin(radians(s_suppkey % 180 - 9.9) / 2) ** 2)), 3) AS metres FROM supplier")
def pandas_udf_haversine(spark, d):
    geo.register(spark)
    table(spark, d, "supplier").createOrReplaceTempView("gs_supplier")
    return spark.sql("SELECT s_suppkey AS id, round(gs_haversine(57.0D, 9.9D, double(s_suppkey % 90), double(s_suppkey % 180)), 3) AS metres FROM gs_supplier")


@query("SELECT s_suppkey AS id, round(2 * 6371008.8 * asin(sqrt(sin(radians(s_suppkey % 90 - 57.0) / 2) ** 2 + cos(radians(57.0)) * cos(radians(s_suppkey % 90)) * sin(radians(s_suppkey % 180 - 9.9) / 2) ** 2)), 3) AS metres FROM supplier")
def native_haversine(spark, d):
    s = F.col("s_suppkey")
    return table(spark, d, "supplier").select(s.alias("id"), F.round(geo.haversine(F.lit(57.0), F.lit(9.9), (s % 90).cast("double"), (s % 180).cast("double")), 3).alias("metres"))


@query(S.with_(f"{S.graph()}, few AS (SELECT * FROM m)", "SELECT a.user_id, round(sum(a.n * b.n) / (sqrt(any_value(x.s)) * sqrt(any_value(y.s))), 6) AS sim FROM few a JOIN few b ON b.user_id = a.user_id + 1 AND a.loc_id = b.loc_id JOIN (SELECT user_id, sum(n * n) AS s FROM few GROUP BY 1) x ON x.user_id = a.user_id JOIN (SELECT user_id, sum(n * n) AS s FROM few GROUP BY 1) y ON y.user_id = b.user_id GROUP BY a.user_id"))
def sparse_map_cosine(spark, d):
    """Visit vectors of users next to each other in number, as maps."""
    m = _graph(spark, d)[0]
    maps = m.groupBy("user_id").agg(F.map_from_entries(F.collect_list(F.struct("loc_id", "n"))).alias("v"))
    other = maps.select((F.col("user_id") - 1).alias("user_id"), F.col("v").alias("u"))
    return maps.join(other, "user_id").select("user_id", F.round(geo.map_cosine(F.col("v"), F.col("u")), 6).alias("sim")).filter("sim > 0")


@query()
def example_vectors(spark, d):
    """All walks over the worked example, before and after one more trip."""
    out = None
    for perturbed in (False, True):
        v = adapters.example_visits(spark, perturbed)
        m, ut = graph.user_location_graph(v).persist(), graph.user_trips(v).persist()
        found = {"hits": walks.rank_hits(m, 60), **{f"user_location_{t}": walks.walk_user_location(m, rounds=60, teleport=t) for t in ("stochastic", "as_printed", "location_only")}, "location": walks.walk_location(graph.location_graph(ut), rounds=60), "two_layer": walks.walk_two_layer(m, ut, rounds=60), "two_layer_nested": walks.walk_two_layer(m, ut, form="nested", rounds=60)}
        for name, r in found.items():
            one = walks.rounded(r.scores, 4).select(F.lit(perturbed).alias("perturbed"), F.lit(name).alias("method"), "id", "score")
            out = one if out is None else out.unionByName(one)
    return out
