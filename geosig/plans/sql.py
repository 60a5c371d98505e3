"""SQL for DuckDB: what each registered query must return, written from the definitions."""

from __future__ import annotations

ROUNDS = 12
EPS = 17.0

TRACKS = """SELECT event_id AS gid, user_id, ts, value AS speed,
  (550000 + (k % 10) * 1000 + CASE poi WHEN 1 THEN 20 WHEN 3 THEN 60 WHEN 4 THEN 300 ELSE 0 END + (event_id * 7919) % 17 - 8)::DOUBLE AS x,
  (6320000 + (k // 10) * 1000 + CASE WHEN poi IN (2, 3) THEN 300 ELSE 0 END + (event_id * 104729) % 19 - 9)::DOUBLE AS y, k, poi
  FROM (SELECT *, json_extract_string(props, '$.k')::INT AS k, (event_id * 31 + user_id * 17) % 5 AS poi FROM events)"""
GAZ = """SELECT p_partkey AS addr_id, p_name || '#' || p_partkey AS address, p_type AS sem, k, poi,
  (550000 + (k % 10) * 1000 + CASE poi WHEN 1 THEN 20 WHEN 3 THEN 60 WHEN 4 THEN 300 ELSE 0 END)::DOUBLE AS x,
  (6320000 + (k // 10) * 1000 + CASE WHEN poi IN (2, 3) THEN 300 ELSE 0 END)::DOUBLE AS y
  FROM (SELECT *, p_partkey % 100 AS k, p_partkey // 100 AS poi FROM part WHERE p_partkey < 500)"""
A = f"""tracks AS ({TRACKS}), gaz AS ({GAZ}),
  steps AS (SELECT *, (epoch_us(lead(ts) OVER w) - epoch_us(ts)) / 1e6 AS dur_s, lead(ts) OVER w AS nxt FROM tracks WINDOW w AS (PARTITION BY user_id ORDER BY ts, gid)),
  stays AS (SELECT gid, user_id, ts AS entry_ts, nxt AS exit_ts, dur_s, x, y FROM steps WHERE dur_s BETWEEN 600 AND 43200),
  fused AS (SELECT a.k, a.poi + 1 AS poi FROM gaz a JOIN gaz b ON a.k = b.k AND b.poi = a.poi + 1 AND a.poi IN (0, 2) AND a.sem = b.sem),
  truth AS (SELECT gid, (t.k * 5 + t.poi - CASE WHEN f.k IS NULL THEN 0 ELSE 1 END)::BIGINT AS truth FROM tracks t LEFT JOIN fused f ON t.k = f.k AND t.poi = f.poi)"""
DENSE = f"""{A}, near AS (SELECT a.gid AS a, b.gid AS b, sqrt((a.x - b.x)**2 + (a.y - b.y)**2) AS dist FROM stays a JOIN stays b ON a.x BETWEEN b.x - 17 AND b.x + 17 AND a.gid <> b.gid AND sqrt((a.x - b.x)**2 + (a.y - b.y)**2) <= 17),
  reached(id, c) AS (SELECT DISTINCT a, a FROM near UNION SELECT n.b, r.c FROM reached r JOIN near n ON r.id = n.a),
  dense AS (SELECT id AS gid, min(c) AS cluster FROM reached GROUP BY id)"""
Q = 3
SAMPLED = f"""{DENSE}, assigned AS (SELECT d.gid, cluster, x, y FROM dense d JOIN stays USING (gid)),
  samples AS (SELECT gid, cluster, x, y FROM (SELECT *, row_number() OVER (PARTITION BY cluster ORDER BY (gid * 7919) % 10007, gid) AS r FROM assigned) WHERE r <= {Q}),
  known AS (SELECT s.gid, s.cluster, s.x, s.y, coalesce(min_by(g.sem, (sqrt((s.x - g.x)**2 + (s.y - g.y)**2), g.addr_id)), 'unknown') AS sem
    FROM samples s LEFT JOIN gaz g ON sqrt((s.x - g.x)**2 + (s.y - g.y)**2) <= 30 GROUP BY ALL)"""
SPLIT = f"""{SAMPLED}, mixed AS (SELECT cluster FROM known WHERE sem <> 'unknown' GROUP BY cluster HAVING min(sem) <> max(sem)),
  parted AS (SELECT a.gid, a.cluster, min_by(k.sem, (sqrt((a.x - k.x)**2 + (a.y - k.y)**2), k.gid)) AS sem FROM assigned a JOIN mixed USING (cluster) JOIN known k ON k.cluster = a.cluster AND k.sem <> 'unknown' GROUP BY ALL),
  split AS (SELECT gid, min(gid) OVER (PARTITION BY cluster, sem) AS cluster FROM parted UNION ALL SELECT gid, cluster FROM assigned WHERE cluster NOT IN (SELECT cluster FROM mixed))"""
FEATURES = f"""{SAMPLED}, cs AS (SELECT d.cluster, s.* FROM dense d JOIN stays s USING (gid)),
  users AS (SELECT cluster, user_id, count(*) AS n FROM cs GROUP BY ALL), sems AS (SELECT cluster, sem, count(*) AS n FROM known WHERE sem <> 'unknown' GROUP BY ALL),
  shape AS (SELECT cluster, avg(x) AS x, avg(y) AS y, avg(dur_s) AS mean_dur, avg(hour(entry_ts) * 3600 + minute(entry_ts) * 60 + second(entry_ts)) AS mean_tod FROM cs GROUP BY cluster)"""
SIMILAR = f"""{FEATURES}, pairs AS (SELECT a.cluster AS c1, b.cluster AS c2, a.mean_dur AS d1, b.mean_dur AS d2, a.mean_tod AS t1, b.mean_tod AS t2 FROM shape a JOIN shape b ON a.cluster < b.cluster AND sqrt((a.x - b.x)**2 + (a.y - b.y)**2) <= 80),
  un AS (SELECT cluster, sqrt(sum(n * n)) AS norm FROM users GROUP BY 1), sn AS (SELECT cluster, sqrt(sum(n * n)) AS norm FROM sems GROUP BY 1),
  cu AS (SELECT c1, c2, sum(a.n * b.n) / any_value(x.norm * y.norm) AS v FROM pairs JOIN users a ON a.cluster = c1 JOIN users b ON b.cluster = c2 AND a.user_id = b.user_id JOIN un x ON x.cluster = c1 JOIN un y ON y.cluster = c2 GROUP BY 1, 2),
  cm AS (SELECT c1, c2, sum(a.n * b.n) / any_value(x.norm * y.norm) AS v FROM pairs JOIN sems a ON a.cluster = c1 JOIN sems b ON b.cluster = c2 AND a.sem = b.sem JOIN sn x ON x.cluster = c1 JOIN sn y ON y.cluster = c2 GROUP BY 1, 2),
  sims AS (SELECT c1, c2, coalesce(cu.v, 0) AS cos_u, coalesce(cm.v, 0) AS cos_s, least(d1, d2) / greatest(d1, d2) AS r_dur, least(t1, t2) / nullif(greatest(t1, t2), 0) AS r_tod FROM pairs LEFT JOIN cu USING (c1, c2) LEFT JOIN cm USING (c1, c2))"""

B = """visits AS (SELECT o_custkey AS user_id, l_suppkey AS loc_id, l_orderkey AS trip_id, row_number() OVER (PARTITION BY l_orderkey ORDER BY l_shipdate, l_linenumber, l_partkey, l_suppkey, l_quantity, l_extendedprice) AS seq,
    l_shipdate AS entry_ts, l_quantity * 3600 AS dur_s, l_partkey, l_linenumber, o_orderdate FROM lineitem JOIN orders ON l_orderkey = o_orderkey),
  places AS (SELECT s_suppkey AS id, (500000 + (s_suppkey * 7919) % 40009)::DOUBLE AS x, (6300000 + (s_suppkey * 104729) % 40013)::DOUBLE AS y, n_name AS sem, n_regionkey FROM supplier JOIN nation ON s_nationkey = n_nationkey)"""


def graph(where: str = "true", source: str = "visits", base: str = B) -> str:
    """CTEs m, ut, c, ids over some visits."""
    return f"""{base}, used AS (SELECT * FROM {source} WHERE {where}), m AS (SELECT user_id, loc_id, count(*) AS n, sum(dur_s) AS dur_s FROM used GROUP BY ALL),
  hops AS (SELECT user_id, loc_id AS src, lead(loc_id) OVER (PARTITION BY user_id, trip_id ORDER BY seq) AS dst FROM used),
  ut AS (SELECT user_id, src, dst, count(*) AS n FROM (SELECT user_id, src, dst FROM hops WHERE src <> dst UNION ALL SELECT user_id, dst, src FROM hops WHERE src <> dst) GROUP BY ALL),
  c AS (SELECT src, dst, sum(n) AS n FROM ut GROUP BY ALL), ids AS (SELECT DISTINCT loc_id AS id FROM m)"""


def with_(ctes: str, body: str) -> str:
    return f"WITH RECURSIVE {ctes} {body}"


def alternate(ctes: str, loc: str, user: str, select: str | None = None, rounds: int = ROUNDS, more: str = "") -> str:
    """Users and places in turn for ``rounds`` rounds: ``loc``/``user`` give a half round's value from the summed links ``s``."""
    return with_(ctes + f""", sizes AS (SELECT count(DISTINCT user_id)::DOUBLE AS mm, count(DISTINCT loc_id)::DOUBLE AS nn FROM m),
  norm AS (SELECT user_id, loc_id, n::DOUBLE AS raw, n / sum(n) OVER (PARTITION BY user_id) AS ar, n / sum(n) OVER (PARTITION BY loc_id) AS ac FROM m),
  w(it, user_id, v) AS (SELECT 0, user_id, 1.0::DOUBLE / (SELECT mm FROM sizes) FROM (SELECT DISTINCT user_id FROM m)
    UNION ALL SELECT it + 1, user_id, {user} FROM (SELECT any_value(it) AS it, n2.user_id, sum(n2.COLU * l.v) AS s FROM (SELECT any_value(it) AS it, loc_id, {loc} AS v FROM (SELECT any_value(w.it) AS it, n1.loc_id, sum(n1.COLL * w.v) AS s FROM w JOIN norm n1 USING (user_id) WHERE w.it < {rounds} GROUP BY n1.loc_id) GROUP BY loc_id, s) l JOIN norm n2 USING (loc_id) GROUP BY n2.user_id)),
  last AS (SELECT n1.loc_id, sum(n1.COLL * w.v) AS s FROM w JOIN norm n1 USING (user_id) WHERE w.it = {rounds - 1} GROUP BY n1.loc_id),
  ranked AS (SELECT loc_id AS id, {loc} AS score FROM last){more}""", select or "SELECT id, round(score, 6) AS score FROM ranked")


def chain(ctes: str, links: str, leak: str, damping: float = 0.85, rounds: int = ROUNDS) -> str:
    """CTE ``ranked`` (id, score): ``rounds`` rounds of a chain over places from links (src, dst, s) and leak (src, d)."""
    return f"""{ctes}, links AS ({links}), leak AS ({leak}), nn AS (SELECT count(*)::DOUBLE AS nn FROM ids),
  walk(it, id, v) AS (SELECT 0, id, 1.0::DOUBLE / (SELECT nn FROM nn) FROM ids UNION ALL
    SELECT any_value(it) + 1, id, sum(part) FROM (
      SELECT it, links.dst AS id, s * v AS part FROM walk JOIN links ON links.src = walk.id WHERE it < {rounds}
      UNION ALL SELECT x.it, ids.id, (x.d + {1 - damping}) / (SELECT nn FROM nn) FROM (SELECT it, sum(coalesce(d, 0) * v) AS d FROM walk LEFT JOIN leak ON leak.src = walk.id WHERE it < {rounds} GROUP BY it) x, ids) GROUP BY id),
  ranked AS (SELECT id, v AS score FROM walk WHERE it = {rounds})"""


def two_layer(ctes: str, visit_weight: float = 1.0, trip_weight: float = 1.0, link: float = 0.85, damping: float = 0.85, far: str = "linked", rounds: int = ROUNDS) -> str:
    share = "coalesce(h / nullif(sum(h) OVER w, 0), 1.0 / count(*) OVER w)" if far == "linked" else "coalesce(h / nullif((SELECT sum(sqrt((a.x - b.x)**2 + (a.y - b.y)**2)) FROM places a, places b WHERE a.id = src AND b.id IN (SELECT id FROM ids)), 0), 0)"
    both = f"""{ctes}, far AS (SELECT ut.*, sqrt((a.x - b.x)**2 + (a.y - b.y)**2) AS h FROM ut JOIN places a ON a.id = src JOIN places b ON b.id = dst),
  qs AS (SELECT user_id, src, dst, {trip_weight} * n / sum(n) OVER w + {1 - trip_weight} * {share} AS q FROM far WINDOW w AS (PARTITION BY user_id, src)),
  sh AS (SELECT user_id, loc_id, {visit_weight} * n / sum(n) OVER w + {1 - visit_weight} * dur_s / sum(dur_s) OVER w AS a FROM m WINDOW w AS (PARTITION BY loc_id)),
  linked AS (SELECT src, dst, sum({damping} * ({link} * a + {1 - link} / (SELECT count(DISTINCT user_id) FROM m)) * q) AS s FROM qs JOIN sh ON sh.user_id = qs.user_id AND sh.loc_id = src GROUP BY ALL)"""
    return chain(both, "SELECT * FROM linked", f"SELECT ids.id AS src, {damping} - coalesce(g.s, 0) AS d FROM ids LEFT JOIN (SELECT src, sum(s) AS s FROM linked GROUP BY src) g ON g.src = ids.id", damping, rounds)


LOC = "0.85 * s + 0.15 / (SELECT nn FROM sizes)"
USER = "0.85 * s + 0.15 / (SELECT mm FROM sizes)"
SCORES = "SELECT id, round(score, 6) AS score FROM ranked"


def ul(ctes: str, loc: str = LOC, user: str = USER, select: str | None = None, rounds: int = ROUNDS) -> str:
    return alternate(ctes, loc, user, select, rounds).replace("COLL", "ar").replace("COLU", "ac")


def location_chain(ctes: str, weight: str = "n", rounds: int = ROUNDS) -> str:
    return chain(ctes, f"SELECT src, dst, 0.85 * {weight} / sum({weight}) OVER (PARTITION BY src) AS s FROM (SELECT src, dst, n, 1 AS one FROM c)", "SELECT id AS src, 0.85 AS d FROM ids WHERE id NOT IN (SELECT src FROM c)", rounds=rounds)


def ranked(value: str) -> str:
    return f"{graph()}, ranked AS (SELECT loc_id AS id, {value}::DOUBLE AS score FROM m GROUP BY loc_id)"


#: Popularity planted in B: places are thinned by their number, and their label follows from it.
SKEW = f"""{B}, used AS (SELECT * FROM visits WHERE (trip_id * 7919 + l_partkey * 104729 + l_linenumber * 31) % 1000 < 1000.0 / (1 + loc_id % 50)),
  labels2 AS (SELECT s_suppkey AS loc_id, CASE WHEN s_suppkey % 50 < 3 THEN 2.0 WHEN s_suppkey % 50 < 10 THEN 1.0 WHEN s_suppkey % 50 < 25 THEN 0.0 ELSE -1.0 END AS label FROM supplier),
  r AS (SELECT loc_id, row_number() OVER (ORDER BY count(*) DESC, loc_id) AS rank FROM used GROUP BY loc_id),
  j AS (SELECT r.*, label, coalesce(label, -2) > 1.5 AS good FROM r LEFT JOIN labels2 USING (loc_id))"""
HELD = f"""{B}, held AS (SELECT loc_id, year(o_orderdate) AS annotator, count(DISTINCT user_id) AS u FROM visits WHERE year(o_orderdate) BETWEEN 1998 AND 2001 GROUP BY ALL),
  scores AS (SELECT loc_id, annotator, ntile(5) OVER (PARTITION BY annotator ORDER BY u, loc_id) - 3 AS score FROM held)"""


SCORE = "SELECT id, score FROM ranked"


def hits(ctes: str, select: str, rounds: int = ROUNDS, more: str = "") -> str:
    return alternate(ctes, "s", "s", select, rounds, more).replace("COLL", "raw").replace("COLU", "raw")


def hubs(ctes: str) -> str:
    """Scores of the users that the final places of HITS give."""
    return hits(ctes, "SELECT id, score / (SELECT sum(score) FROM hub) AS score FROM hub", more=", hub AS (SELECT user_id AS id, sum(n * score) AS score FROM m JOIN ranked ON ranked.id = m.loc_id GROUP BY user_id)")


def printed(ctes: str, rounds: int = ROUNDS) -> str:
    return ul(ctes, "(0.85 * s + 0.15 / (SELECT mm FROM sizes)) / (0.85 + 0.15 * (SELECT nn / mm FROM sizes))", "(0.85 * s + 0.15 / (SELECT nn FROM sizes)) / (0.85 + 0.15 * (SELECT mm / nn FROM sizes))", SCORE, rounds)


def location_only(ctes: str, rounds: int = ROUNDS) -> str:
    return ul(ctes, user="s", select=SCORE, rounds=rounds)


def method(ctes: str, name: str, select: str | None = None, rounds: int = ROUNDS) -> str:
    """(id, score) by a method's name, over the CTEs of a graph."""
    if name in ("visits", "durations"):
        return with_(ctes, f"SELECT loc_id AS id, sum({'n' if name == 'visits' else 'dur_s'})::DOUBLE AS score FROM m GROUP BY loc_id")
    if name == "hits":
        return hits(ctes, select or "SELECT id, score / (SELECT sum(score) FROM ranked) AS score FROM ranked", rounds)
    if name == "user_location":
        return ul(ctes, select=SCORE, rounds=rounds)
    if name == "location":
        return with_(location_chain(ctes, rounds=rounds), SCORE)
    return with_(two_layer(ctes, *((0.3, 0.3) if name == "two_layer_st" else (1.0, 1.0)), rounds=rounds), SCORE)


def scores_of(base: str, source: str, methods) -> str:
    """(method, id, score) of some methods over the visits that ``source`` names."""
    g = graph(source=source, base=base)
    return " UNION ALL ".join(f"(SELECT '{x}' AS method, id, score FROM ({method(g, x)}))" for x in methods)


def ranks(scores: str, by: str = "method") -> str:
    return f"WITH given AS MATERIALIZED ({scores}) SELECT *, row_number() OVER (PARTITION BY {by} ORDER BY round(score, 9) DESC, id) AS rank FROM given"


def quality(scores: str, labels: str, by: str = "method") -> str:
    """MAP, precision and nDCG of each ranking, over the places it ranks."""
    ndcg = lambda n: f"round(sum((label + 2) / log2(rank + 1)) FILTER (rank <= {n}) / sum((label + 2) / log2(best + 1)) FILTER (best <= {n}), 6) AS ndcg{n}"
    return f"""WITH r AS MATERIALIZED ({ranks(scores, by)}), j AS (SELECT r.*, coalesce(label, -2) AS label FROM r LEFT JOIN ({labels}) l ON l.loc_id = r.id),
  k AS (SELECT *, row_number() OVER (PARTITION BY {by} ORDER BY label DESC, id) AS best, CASE WHEN label > 1.5 THEN row_number() OVER (PARTITION BY {by}, label > 1.5 ORDER BY rank) END AS hit FROM j)
  SELECT {by}, round(sum(hit / rank) / nullif(count(hit), 0), 6) AS map, round(count(*) FILTER (label > 1.5 AND rank <= 20) / 20, 6) AS p20, round(count(*) FILTER (label > 1.5 AND rank <= 50) / 50, 6) AS p50, {ndcg(20)}, {ndcg(50)} FROM k GROUP BY {by}"""


def nested(ctes: str, select: str = SCORES, rounds: int = ROUNDS) -> str:
    """A walk of its own for every user over their places with trips, then users and places in turn."""
    return with_(ctes + f""", nn AS (SELECT count(*)::DOUBLE AS nn FROM ids), mm AS (SELECT count(DISTINCT user_id)::DOUBLE AS mm FROM m),
  qs AS (SELECT user_id, src, dst, n / sum(n) OVER (PARTITION BY user_id, src) AS q FROM ut), sh AS (SELECT user_id, loc_id, n / sum(n) OVER (PARTITION BY loc_id) AS a FROM m),
  own AS (SELECT DISTINCT user_id, src AS id FROM ut),
  solo(it, user_id, id, p) AS (SELECT 0, user_id, id, 1.0::DOUBLE / (SELECT nn FROM nn) FROM own UNION ALL
    SELECT any_value(it) + 1, user_id, id, sum(part) FROM (
      SELECT it, solo.user_id, qs.dst AS id, 0.85 * q * p AS part FROM solo JOIN qs ON qs.user_id = solo.user_id AND qs.src = solo.id WHERE it < {rounds}
      UNION ALL SELECT h.it, own.user_id, own.id, (0.85 * (1 - h.held) + 0.15) / (SELECT nn FROM nn) FROM (SELECT it, user_id, sum(p) AS held FROM solo WHERE it < {rounds} GROUP BY it, user_id) h JOIN own USING (user_id)) GROUP BY user_id, id),
  last AS (SELECT user_id, id, p FROM solo WHERE it = {rounds}),
  rest AS (SELECT u.user_id, coalesce((1 - h.held) / nullif((SELECT nn FROM nn) - h.k, 0), CASE WHEN h.k IS NULL THEN 1 / (SELECT nn FROM nn) ELSE 0 END) AS t FROM (SELECT DISTINCT user_id FROM m) u LEFT JOIN (SELECT user_id, sum(p) AS held, count(*) AS k FROM last GROUP BY user_id) h USING (user_id)),
  over_ AS (SELECT last.user_id, last.id, p - t AS e FROM last JOIN rest USING (user_id)),
  w(it, id, v) AS (SELECT 0, id, 1.0::DOUBLE / (SELECT nn FROM nn) FROM ids UNION ALL
    SELECT any_value(it) + 1, id, sum(part) FROM (
      WITH us AS (SELECT it, user_id, sum(part) AS u FROM (SELECT it, user_id, 0.85 * a * v AS part FROM w JOIN sh ON sh.loc_id = w.id WHERE it < {rounds} UNION ALL SELECT x.it, y.user_id, 0.15 / (SELECT mm FROM mm) * x.v FROM (SELECT it, sum(v) AS v FROM w WHERE it < {rounds} GROUP BY it) x, (SELECT DISTINCT user_id FROM m) y) GROUP BY it, user_id)
      SELECT it, over_.id, e * u AS part FROM us JOIN over_ USING (user_id)
      UNION ALL SELECT f.it, ids.id, f.t FROM (SELECT it, sum(u * t) AS t FROM us JOIN rest USING (user_id) GROUP BY it) f, ids) GROUP BY id),
  ranked AS (SELECT id, v AS score FROM w WHERE it = {rounds})""", select)


def visits_denominator(ctes: str) -> str:
    """Trips over visits: rows need not sum to one, and every round is scaled to one."""
    return with_(ctes + f""", nn AS (SELECT count(*)::DOUBLE AS nn FROM ids), sh AS (SELECT user_id, loc_id, n AS visits, n / sum(n) OVER (PARTITION BY loc_id) AS a FROM m),
  linked AS (SELECT src, dst, sum(0.85 * (0.85 * a + 0.15 / (SELECT count(DISTINCT user_id) FROM m)) * n / visits) AS s FROM ut JOIN sh ON sh.user_id = ut.user_id AND sh.loc_id = src GROUP BY ALL),
  leak AS (SELECT ids.id AS src, greatest(0.85 - coalesce(g.s, 0), 0) AS d FROM ids LEFT JOIN (SELECT src, sum(s) AS s FROM linked GROUP BY src) g ON g.src = ids.id),
  walk(it, id, v) AS (SELECT 0, id, 1.0::DOUBLE / (SELECT nn FROM nn) FROM ids UNION ALL
    SELECT it, id, v / sum(v) OVER () FROM (SELECT any_value(it) + 1 AS it, id, sum(part) AS v FROM (
      SELECT it, dst AS id, s * v AS part FROM walk JOIN linked ON linked.src = walk.id WHERE it < {ROUNDS}
      UNION ALL SELECT x.it, ids.id, (x.d + 0.15) / (SELECT nn FROM nn) FROM (SELECT it, sum(coalesce(d, 0) * v) AS d FROM walk LEFT JOIN leak ON leak.src = walk.id WHERE it < {ROUNDS} GROUP BY it) x, ids) GROUP BY id)),
  ranked AS (SELECT id, v AS score FROM walk WHERE it = {ROUNDS})""", SCORES)
