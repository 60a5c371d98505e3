"""Registered queries against DuckDB on the smallest tables, and shapes of their plans."""

import duckdb
import pytest
from pyspark.sql import functions as F

from geosig.operators import cells, clustering, metrics, refine, tracks
from geosig.operators.components import connected_components
from geosig.plans.experiments import ORACLES, QUERIES
from geosig.sources import adapters, tables

SAMPLE = ["records_clean", "stays_gap", "stays_speed", "stay_funnel", "density_clusters", "kmeans_given", "split_clusters", "cluster_similarity", "histories_events", "user_trip_matrix", "rank_hits", "walk_ul_as_printed", "walk_ll", "st_full", "geo_query", "average_precision", "ndcg_20", "covisits", "asof_previous_stay", "stream_stays", "table4_ranking_quality", "two_layer_nested", "rank_hits_joined", "raw_against_semantic", "example_vectors", "cap_agreement", "bucketed_sink"]


@pytest.fixture(scope="module")
def duck(sf):
    c = duckdb.connect()
    for t in ("region", "nation", "customer", "supplier", "part", "orders", "lineitem", "events", "embeddings", "conversations"):
        c.sql(f"create view {t} as select * from '{sf}/{t}.parquet'")
    return c


def rows(df):
    names = sorted(df.columns)
    return sorted(map(tuple, df[names].astype(object).where(df[names].notna(), None).values.tolist()), key=repr)


@pytest.mark.parametrize("name", SAMPLE)
def test_against_sql(spark, sf, duck, name):
    got = QUERIES[name](spark, sf).toPandas()
    want = duck.sql(ORACLES[name]).df()
    assert sorted(got.columns) == sorted(want.columns) and len(got) == len(want)
    for a, b in zip(rows(got), rows(want)):
        assert all(x == pytest.approx(y, rel=1e-6, abs=1e-6) if isinstance(x, float) else x == y for x, y in zip(a, b))


def plan(df):
    return df._jdf.queryExecution().toString()


def test_plans(spark, sf):
    s = tracks.extract_stays_gap(tracks.clean_tracks(adapters.tracks(spark, sf)))
    physical = plan(s).split("== Physical Plan ==")[1]
    assert physical.count("Exchange") == 1  # cleaning and stays share one shuffle by user
    near = plan(cells.near_join(s, s, 17.0, "gid", "gid")).split("== Physical Plan ==")[1]
    assert "CartesianProduct" not in near and "NestedLoop" not in near
    scan = plan(tables.table(spark, sf, "orders").filter("o_custkey = 5").select("o_orderkey"))
    assert "PushedFilters: [IsNotNull(o_custkey), EqualTo(o_custkey,5)]" in scan and "ReadSchema: struct<o_orderkey:bigint,o_custkey:bigint>" in scan


def test_density_fast_path_is_the_cut_of_the_ordering(spark, sf):
    s = tracks.extract_stays_gap(adapters.tracks(spark, sf)).persist()
    fast = {r["gid"]: r["cluster"] for r in clustering.cluster_density(s).collect()}
    order = clustering.density_ordering(s).collect()
    assert {r["gid"] for r in order if r["core"] is not None} == set(fast)
    by = {}
    for r in order:
        by.setdefault(r["comp"], set()).add(r["gid"])
    assert all(len({fast.get(g) for g in m}) == 1 for m in by.values())
    slow = {r["gid"]: r["cluster"] for r in clustering.cluster_density(s, min_pts=3).collect()}
    assert set(slow) <= set(fast)


def test_measures_of_perfect_and_empty(spark):
    a = spark.createDataFrame([(i, i % 3) for i in range(9)], "gid long, cluster long")
    t = metrics.contingency(a, a.withColumnRenamed("cluster", "truth"))
    assert metrics.purity(t).first()[0] == 1 and metrics.cluster_entropy(t).first()[0] == 0
    assert all(metrics.nmi(t, n).first()[0] == pytest.approx(1) for n in ("arithmetic", "geometric", "min", "max", "joint"))
    labels = spark.createDataFrame([(1, 2.0), (2, 2.0), (3, 0.0)], "loc_id long, label double")
    best = spark.createDataFrame([(1, 1), (2, 2), (3, 3)], "id long, rank int")
    assert metrics.average_precision(best, labels).first()[0] == 1 and metrics.ndcg_at(best, labels, 3).first()[0] == pytest.approx(1)
    assert metrics.average_precision(best, labels.filter("label < 1")).first()[0] is None
    assert metrics.precision_at(best, labels, 2).first()[0] == 1
    assert metrics.rank_agreement(best, best, 3).first()["tau"] == 1


def test_components_by_rounds_are_those_of_one_task(spark):
    edges = spark.createDataFrame([(i, i * 7919 % 60) for i in range(40)] + [(100 + i, 101 + i) for i in range(9)] + [(5, 5), (None, 3)], "a long, b long")
    one = sorted(map(tuple, connected_components(edges).collect()))
    assert one == sorted(map(tuple, connected_components(edges, most_in_one_task=0).collect()))
    assert {c for i, c in one if i >= 100} == {100} and connected_components(edges.limit(0)).count() == 0


def test_homes_and_edges_of_stays(spark):
    v = spark.createDataFrame([(1, 7, 1, i, f"2024-01-0{i} 23:00:00", 10.0) for i in (1, 2)] + [(1, 8, 1, 3, "2024-01-03 12:00:00", 10.0)], "user_id long, loc_id long, trip_id long, seq long, t string, dur_s double").withColumn("entry_ts", F.to_timestamp("t"))
    homes = tracks.home_places(v)
    assert [tuple(r) for r in homes.collect()] == [(1, 7)]
    assert tracks.drop_homes(v, homes, True).count() == 1 and tracks.drop_homes(v, homes).first()["part"] == 2
    empty = spark.createDataFrame([], tables.RECORD)
    assert tracks.extract_stays_gap(tracks.clean_tracks(empty, max_speed=1.0)).count() == 0
    odd = spark.createDataFrame([(1, 1, None, 0.0, 0.0, 0.0), (2, 1, None, float("nan"), 0.0, 0.0)], tables.RECORD)
    assert tracks.clean_tracks(odd).count() == 0


def test_anchored_stays_over_months_and_batches(spark):
    """A stay over a month's end is one stay, in whatever batches its records arrive."""
    rows = [(i, u, f"2024-0{1 if i < 5 else 2}-{31 if i < 5 else 1} {(23 * 60 + 55 + i) // 60 % 24:02d}:{(55 + i) % 60:02d}:00", 0.0 if i < 12 else 900.0 * i, 0.0) for u in (1, 2) for i in range(15)]
    rec = spark.createDataFrame(rows, "gid long, user_id long, t string, x double, y double").withColumn("ts", F.to_timestamp("t"))
    want = [(0, u, 660.0, 12) for u in (1, 2)]
    was = spark.conf.get("spark.sql.execution.arrow.maxRecordsPerBatch")
    for size in (was, "4"):
        spark.conf.set("spark.sql.execution.arrow.maxRecordsPerBatch", size)
        got = tracks.extract_stays_anchor(rec, 10.0, 600.0).orderBy("user_id").collect()
        spark.conf.set("spark.sql.execution.arrow.maxRecordsPerBatch", was)
        assert [(r["gid"], r["user_id"], r["dur_s"], r["n_records"]) for r in got] == want


def test_refinement_recovers_planted_places(spark, sf):
    s, g = tracks.extract_stays_gap(adapters.tracks(spark, sf)).persist(), adapters.gazetteer(spark, sf)
    a = clustering.cluster_density(s).join(s.select("gid", "x", "y"), "gid").select("gid", "x", "y", "cluster").persist()
    truth = adapters.planted_places(spark, sf)
    before = metrics.purity(metrics.contingency(a, truth)).first()[0]
    full = refine.refine_locations(a, s, g, q=10_000, do_merge=False)
    assert metrics.purity(metrics.contingency(full, truth)).first()[0] >= before


def test_merging_goes_on_until_nothing_merges(spark, monkeypatch):
    """One pair a round, so seven rounds for eight clusters."""
    a = spark.createDataFrame([(i, 5.0 * i, 0.0, i) for i in range(8)], "gid long, x double, y double, cluster long")
    s = a.select("gid", F.lit(1).cast("long").alias("user_id"), F.lit("2024-01-01 12:00:00").cast("timestamp").alias("entry_ts"), F.lit(1.0).alias("dur_s"), "x", "y")
    g = a.select(F.col("gid").alias("addr_id"), "x", "y", F.lit("s").alias("sem"))
    monkeypatch.setattr(refine, "cluster_similarity", lambda features, pairs: pairs.orderBy("c1", "c2").limit(1).withColumn("sim", F.lit(9.0)))
    assert {r["cluster"] for r in refine.refine_locations(a, s, g, do_split=False).select("cluster").collect()} == {0}


def test_record_logs_and_rankings_on_disk(spark, tmp_path):
    (tmp_path / "a.csv").write_text("gid,user_id,ts,x,y,speed\n1,2,2024-01-01 00:00:00,1.5,2,0\nx,2,2024-01-01 00:00:00,1,2,0\n")
    rows = tables.read_record_log(spark, str(tmp_path / "a.csv")).collect()
    assert [r["gid"] for r in rows] == [1, None] and rows[0]["_corrupt"] is None and rows[1]["_corrupt"]
    r = spark.createDataFrame([(1, 0.2), (2, 0.8)], "id long, score double")
    tables.save_ranking(r, str(tmp_path / "r"), "all")
    assert [x["id"] for x in tables.load_ranking(spark, str(tmp_path / "r"), "all", 1).collect()] == [2]


def _crowded(spark):
    """Points on a few coordinates, many on some, as (gid, x, y); and plain lists of them."""
    at = [(i * 7919 % 97, float(i * i % 13 * 4), float(i * 31 % 7 * 9)) for i in range(97)] + [(200, 900.0, 900.0), (201, 900.0, 910.0), (202, 900.0, 910.0)]
    return spark.createDataFrame(at, "gid long, x double, y double"), sorted(at)


def _ordering(pts, eps, min_pts):
    """The plain ordering over all points at once: {gid: (reach, core)} and the order."""
    import heapq
    import math

    far = {(a[0], b[0]): math.hypot(a[1] - b[1], a[2] - b[2]) for a in pts for b in pts}
    ids = [p[0] for p in pts]
    core = {i: d if (d := sorted(far[i, j] for j in ids)[min_pts - 1]) <= eps else None for i in ids}
    reach, done, out = {}, set(), []
    for s in ids:
        queue = [] if s in done else [(math.inf, s)]
        while queue:
            r, i = heapq.heappop(queue)
            if i in done:
                continue
            done.add(i)
            out.append((i, None if r == math.inf else r, core[i]))
            for j in ids if core[i] is not None else []:
                if j not in done and far[i, j] <= eps and (new := max(core[i], far[i, j])) < reach.get(j, math.inf):
                    reach[j] = new
                    heapq.heappush(queue, (new, j))
    return out


@pytest.mark.parametrize("min_pts", [2, 3, 5])
def test_points_of_one_spot_are_ordered_as_if_apart(spark, min_pts):
    points, plain = _crowded(spark)
    rows = clustering.density_ordering(points, 9.0, min_pts).collect()
    by = {}
    for r in rows:
        by.setdefault(r["comp"], []).append(r)
    want = {g: (r, c) for g, r, c in _ordering(plain, 9.0, min_pts)}
    order = [g for g, _, _ in _ordering(plain, 9.0, min_pts)]
    assert {r["gid"]: (r["reach"], r["core"]) for r in rows} == want
    for comp, some in by.items():
        some = [r["gid"] for r in sorted(some, key=lambda r: r["pos"])]
        assert comp == min(some) and some == [g for g in order if g in set(some)] and len(some) == len(set(some))
    if min_pts == 2:  # counts spots: 3 points of 2 coordinates
        assert clustering.density_ordering(points.filter("gid >= 200"), 17.0, 2, max_component=2).count() == 3


def test_density_of_crowded_spots(spark):
    points, plain = _crowded(spark)
    far = lambda a, b: ((a[1] - b[1]) ** 2 + (a[2] - b[2]) ** 2) ** 0.5
    for k in (2, 3, 6):
        core = [p for p in plain if sum(far(p, q) <= 9 for q in plain) >= k]
        name = {p[0]: p[0] for p in core}
        for _ in core:
            name = {p[0]: min(name[q[0]] for q in core if far(p, q) <= 9) for p in core}
        want = dict(name)
        for p in plain:
            if p[0] not in name and (near := sorted((far(p, q), q[0]) for q in core if far(p, q) <= 9)) and k > 2:
                want[p[0]] = name[near[0][1]]
        assert {r["gid"]: r["cluster"] for r in clustering.cluster_density(points, 9.0, k).collect()} == want
    spot = {}
    for g, x, y in plain:
        spot[x, y] = min(g, spot.get((x, y), g))
    links = {(r["a"], r["b"]): r["dist"] for r in clustering.near_links(points, 9.0).collect()}
    want = {(spot[x, y], g): 0.0 for g, x, y in plain if spot[x, y] != g} | {(p[0], q[0]): far(p, q) for p in plain for q in plain if p[0] < q[0] and 0 < far(p, q) <= 9 and spot[p[1:]] == p[0] and spot[q[1:]] == q[0]}
    assert links == {k: pytest.approx(v) for k, v in want.items()}


@pytest.mark.parametrize("name", ["example_matrix", "near_neighbours", "density_three_points"])
def test_more_against_sql(spark, sf, duck, name):
    test_against_sql(spark, sf, duck, name)


def test_the_matrix_is_of_a_given_table(spark, sf):
    assert any(f.endswith("lineitem.parquet") for f in QUERIES["example_matrix"](spark, sf).inputFiles())


def test_ordering_makes_its_points_once(spark, sf):
    """What the ordering returns reads points that were written once; the stays' own shuffle by user is not in its plan again."""
    s = tracks.extract_stays_gap(adapters.tracks(spark, sf))
    physical = plan(clustering.density_ordering(s)).split("== Physical Plan ==")[1]
    assert "user_id" not in physical and "events.parquet" not in physical
