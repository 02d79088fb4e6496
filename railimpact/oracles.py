"""DuckDB twins of queries(): the same rules written independently, with a recursive search for distances."""

from __future__ import annotations

from .sources.fixtures import EVENTS, MAIN_EVENTS
from .surrounding_oracles import oracles as surrounding

_EVENTS = ", ".join(f"({e}, {d}, {s}, {m}, {s + m // 30 - 1})" for e, d, s, m, _ in EVENTS)
_REMOVED = " UNION ALL ".join(f"SELECT {e} AS event_id, u, v, line FROM links WHERE {rule}" for e, *_, rule in EVENTS)

NET = f"""
ev(event_id, day, slot, minutes, last_slot) AS (VALUES {_EVENTS}),
one AS (
  SELECT n_nationkey AS u, n_nationkey + 5 AS v, n_nationkey % 5 AS line FROM nation WHERE n_nationkey < 20
  UNION ALL SELECT n_nationkey, n_nationkey + 1, 5 FROM nation WHERE n_nationkey % 5 < 4 AND n_nationkey // 5 IN (0, 2, 4)),
links AS (SELECT u, v, line FROM one UNION ALL SELECT v, u, line FROM one),
removed AS ({_REMOVED}),
nets AS (
  SELECT 0 AS event_id, u, v FROM links
  UNION ALL SELECT e.event_id, l.u, l.v FROM links l, ev e WHERE e.event_id <= {MAIN_EVENTS}
    AND NOT EXISTS (SELECT 1 FROM removed r WHERE r.event_id = e.event_id AND r.u = l.u AND r.v = l.v)),
walk(event_id, o, d, h) AS (
  SELECT event_id, u, v, 1 FROM nets
  UNION SELECT w.event_id, w.o, n.v, w.h + 1 FROM walk w JOIN nets n ON n.event_id = w.event_id AND n.u = w.d WHERE w.h < 24 AND n.v <> w.o),
dist AS (SELECT event_id, o, d, min(h) AS hops FROM walk GROUP BY ALL),
hops AS (SELECT o, d, hops FROM dist WHERE event_id = 0),
cmp AS (
  SELECT e.event_id, h.o, h.d, h.hops AS d_normal, x.hops AS d_disrupted
  FROM hops h CROSS JOIN (SELECT event_id FROM ev WHERE event_id <= {MAIN_EVENTS}) e
  LEFT JOIN dist x ON x.event_id = e.event_id AND x.o = h.o AND x.d = h.d),
aff AS (SELECT *, CASE WHEN d_disrupted IS NULL THEN 'cut' ELSE 'long' END AS kind FROM cmp WHERE d_disrupted IS NULL OR d_disrupted - d_normal > 1)"""

REPORTS = """
reports AS (
  SELECT event_id, CAST(date_diff('day', DATE '2023-12-31', CAST(ts AS DATE)) AS INT) AS day,
    CAST(2 * hour(ts) + minute(ts) // 30 AS INT) AS slot, CAST(floor(value) AS INT) AS minutes
  FROM events)"""

TRIPS = f"""{NET},
raw AS (
  SELECT o_custkey AS user_id, (date_diff('day', DATE '1995-01-01', CAST(o_orderdate AS DATE)) + 13 * l_linenumber) % 91 AS day,
    c_nationkey AS h, l_linenumber % 2 = 1 AS outward, l_partkey % 4 AS q, (l_quantity - 25) / 25 AS noise,
    CASE WHEN (o_custkey // 6) % 4 <> 3 AND (7 * l_orderkey + 3 * l_linenumber + l_partkey) % 10 < 8
      THEN (c_nationkey + 4 + 3 * (o_custkey % 6)) % 25 ELSE s_nationkey END AS z
  FROM lineitem JOIN orders ON l_orderkey = o_orderkey JOIN customer ON o_custkey = c_custkey JOIN supplier ON l_suppkey = s_suppkey),
base AS (
  SELECT r.user_id, r.day, CASE WHEN outward THEN 14 ELSE 36 END + q AS slot, hops.o, hops.d, 4 + 2.5::DOUBLE * hops + noise AS minutes
  FROM raw r JOIN hops ON hops.o = CASE WHEN outward THEN h ELSE z END AND hops.d = CASE WHEN outward THEN z ELSE h END
  WHERE z <> h AND day % 7 NOT IN (0, 6)),
att AS (
  SELECT e.event_id, x.user_id, e.day, e.slot + (x.user_id % (e.minutes // 2)) // 30 AS slot, a.o, a.d,
    (31 * x.user_id + 17 * a.o + a.d) % 100 < greatest(5, 65 - 20 * (a.o % 5 <> a.d % 5 AND a.o // 5 <> a.d // 5)::INT - 4 * a.d_normal) AS stays,
    4 + 2.5::DOUBLE * a.d_normal + 6 + 3 * a.d_normal + 8 * (a.o % 5 <> a.d % 5 AND a.o // 5 <> a.d // 5)::INT + x.user_id % 5 - 2 AS minutes
  FROM (SELECT c_custkey AS user_id, c_nationkey AS h, (c_nationkey + 4 + 3 * (c_custkey % 6)) % 25 AS w FROM customer WHERE (c_custkey // 6) % 4 <> 3) x
  CROSS JOIN ev e JOIN aff a ON a.event_id = e.event_id AND a.o = CASE WHEN e.slot < 20 THEN h ELSE w END AND a.d = CASE WHEN e.slot < 20 THEN w ELSE h END),
trips AS (
  SELECT user_id, day, slot, o, d, minutes, FALSE AS alternative FROM base b
  WHERE NOT EXISTS (SELECT 1 FROM aff a JOIN ev e ON e.event_id = a.event_id WHERE e.day = b.day AND b.slot BETWEEN e.slot AND e.last_slot AND a.o = b.o AND a.d = b.d)
  UNION ALL SELECT user_id, day, slot, o, d, minutes, TRUE FROM att WHERE stays),
past AS (
  SELECT e.event_id, t.* FROM trips t JOIN ev e ON e.event_id <= {MAIN_EVENTS} AND t.day < e.day AND t.day >= e.day - 60 AND t.slot BETWEEN e.slot AND e.last_slot),
counts AS (SELECT event_id, user_id, o, d, count(*) AS m FROM past GROUP BY ALL),
dom AS (
  SELECT event_id, user_id, first(o ORDER BY m DESC, o, d) AS o, first(d ORDER BY m DESC, o, d) AS d, max(m) AS m_h, CAST(sum(m) AS BIGINT) AS total, count(*) AS n_od, list_sort(list(m)) AS ms
  FROM counts GROUP BY event_id, user_id),
freq AS (
  SELECT *, round(list_reduce(list_prepend(0.0::DOUBLE, list_transform(ms, lambda m: m::DOUBLE)), lambda acc, m: acc - m / total * ln(m / total)), 9) AS entropy
  FROM dom WHERE m_h >= greatest(total * 0.5, 5)),
reg AS (
  SELECT event_id, user_id, o, d, m_h, total FROM (
    SELECT *, row_number() OVER (PARTITION BY event_id, m_h ORDER BY entropy DESC, user_id DESC) AS r, count(*) OVER (PARTITION BY event_id, m_h) AS c FROM freq)
  WHERE r > floor(0.25 * c)),
today AS (
  SELECT e.event_id, t.user_id, t.o, t.d, sum(CAST(round(t.minutes * 100) AS BIGINT)) / (count(t.minutes) * 100) AS minutes FROM trips t JOIN ev e ON t.day = e.day AND t.slot BETWEEN e.slot AND e.last_slot WHERE t.alternative AND e.event_id <= {MAIN_EVENTS} GROUP BY ALL),
stay AS (
  SELECT r.event_id, r.o, r.d, count(*) AS riders_normal, count(y.minutes) AS riders_disrupted, sum(CAST(round(y.minutes * 100) AS BIGINT)) / (count(y.minutes) * 100) AS t_dis
  FROM reg r JOIN aff a ON a.event_id = r.event_id AND a.o = r.o AND a.d = r.d
  LEFT JOIN today y ON y.event_id = r.event_id AND y.user_id = r.user_id AND y.o = r.o AND y.d = r.d GROUP BY ALL),
nor AS (SELECT event_id, o, d, sum(CAST(round(minutes * 100) AS BIGINT)) / (count(minutes) * 100) AS t_nor FROM past GROUP BY ALL),
lab AS (
  SELECT event_id, o, d, riders_normal, riders_disrupted, round(riders_disrupted / riders_normal, 6) AS stay_ratio,
    round(t_nor, 4) AS t_normal, round(t_dis, 4) AS t_disrupted, round(t_dis - t_nor, 4) AS delay
  FROM stay LEFT JOIN nor USING (event_id, o, d)),
sums AS (SELECT event_id, sum(stay_ratio) AS s, count(stay_ratio) AS n FROM lab GROUP BY 1),
cerr AS (
  SELECT 'constant' AS method, l.event_id, abs(l.stay_ratio - (SELECT sum(s) / sum(n) FROM sums x WHERE x.event_id <> l.event_id)) AS ae FROM lab l)"""

ERR = f"""{NET},
err AS (
  SELECT 'm' || k AS method, event_id, r AS round, o, d, ((o * 13 + d * 7 + r * 5 + event_id * 11 + k * 3) % 97) / 97.0::DOUBLE AS ae
  FROM aff, range(1, 3) x(k), range(1, 11) y(r)),
per AS (SELECT method, round, avg(m) AS m FROM (SELECT method, round, event_id, avg(ae) AS m FROM err GROUP BY ALL) GROUP BY ALL),
off AS (SELECT method, round, round(m - avg(m) OVER (PARTITION BY method), 6) AS "offset" FROM per)"""

STOPS = """
st AS (SELECT vec_id AS stop_id, label AS service, embedding[2]::DOUBLE AS rk, embedding[4]::DOUBLE AS jit FROM embeddings),
sq AS (SELECT *, row_number() OVER (PARTITION BY service ORDER BY rk, stop_id) - 1 AS seq, count(*) OVER (PARTITION BY service) AS n FROM st),
stops AS (
  SELECT service, stop_id, seq, CASE WHEN service % 2 = 0 THEN 10000::DOUBLE * seq / n ELSE 1000::DOUBLE * service + 400 * jit END AS x,
    CASE WHEN service % 2 = 0 THEN 1000::DOUBLE * (service + 1) + 400 * jit ELSE 10000::DOUBLE * seq / n END AS y FROM sq)"""

ROUTES = f"""{TRIPS}, {STOPS},
reach AS (SELECT n_nationkey AS s, service AS k, round(sqrt((x - 1000 - 2000 * (n_nationkey // 5)) ** 2 + (y - 1000 - 2000 * (n_nationkey % 5)) ** 2), 4) AS w, seq, x, y,
    sqrt((x - 1000 - 2000 * (n_nationkey // 5)) ** 2 + (y - 1000 - 2000 * (n_nationkey % 5)) ** 2) AS exact FROM stops, nation),
near AS (SELECT s, k, m.w AS w, m.seq AS q, m.x AS x, m.y AS y FROM (SELECT s, k, min(struct_pack(w := w, seq := seq, x := x, y := y)) AS m FROM reach WHERE exact < 500 GROUP BY 1, 2)),
chg AS (SELECT a, b, m.* FROM (SELECT a.service AS a, b.service AS b, min(struct_pack(w := round(sqrt((a.x - b.x) ** 2 + (a.y - b.y) ** 2), 4), sa := a.seq, sb := b.seq, ax := a.x, ay := a.y, bx := b.x, by_ := b.y)) AS m
    FROM stops a JOIN stops b ON a.service <> b.service AND sqrt((a.x - b.x) ** 2 + (a.y - b.y) ** 2) < 500 GROUP BY 1, 2)),
rails AS (SELECT event_id, o, d, hops FROM dist WHERE event_id > 0),
found AS (
  SELECT event_id, o, d, d_normal, 'B' || p.k AS signature, 1 AS n_legs, round(p.w + r.w, 4) AS walk_m, 0::DOUBLE AS rail_stops, abs(p.q - r.q)::DOUBLE AS bus_stops, sqrt((p.x - r.x) ** 2 + (p.y - r.y) ** 2) AS ride, [p.w]::DOUBLE[] AS lw, [abs(p.q - r.q)]::DOUBLE[] AS ls
    FROM aff JOIN near p ON p.s = o JOIN near r ON r.s = d AND r.k = p.k
  UNION ALL SELECT event_id, o, d, d_normal, 'B' || p.k || '>B' || r.k, 2, round(p.w + c.w + r.w, 4), 0, abs(p.q - sa) + abs(sb - r.q), sqrt((p.x - ax) ** 2 + (p.y - ay) ** 2) + sqrt((bx - r.x) ** 2 + (by_ - r.y) ** 2), [p.w, c.w]::DOUBLE[], [abs(p.q - sa), abs(sb - r.q)]::DOUBLE[]
    FROM aff JOIN near p ON p.s = o JOIN chg c ON c.a = p.k JOIN near r ON r.s = d AND r.k = c.b
  UNION ALL SELECT a.event_id, a.o, a.d, d_normal, 'R' || a.o || '-' || t.d || '>B' || p.k, 2, round(p.w + r.w, 4), t.hops, abs(p.q - r.q), t.hops * 2000 + sqrt((p.x - r.x) ** 2 + (p.y - r.y) ** 2), [0, p.w]::DOUBLE[], [t.hops, abs(p.q - r.q)]::DOUBLE[]
    FROM aff a JOIN rails t ON t.event_id = a.event_id AND t.o = a.o AND t.d <> a.d JOIN near p ON p.s = t.d JOIN near r ON r.s = a.d AND r.k = p.k
  UNION ALL SELECT a.event_id, a.o, a.d, d_normal, 'B' || p.k || '>R' || t.o || '-' || a.d, 2, round(p.w + r.w, 4), t.hops, abs(p.q - r.q), t.hops * 2000 + sqrt((p.x - r.x) ** 2 + (p.y - r.y) ** 2), [p.w, r.w]::DOUBLE[], [abs(p.q - r.q), t.hops]::DOUBLE[]
    FROM aff a JOIN rails t ON t.event_id = a.event_id AND t.d = a.d AND t.o <> a.o JOIN near p ON p.s = a.o JOIN near r ON r.s = t.o AND r.k = p.k),
cand AS (SELECT event_id, o, d, signature, n_legs, walk_m, rail_stops, bus_stops, round(ride / (d_normal * 2000), 6) AS detour, lw, ls FROM found WHERE round(ride / (d_normal * 2000), 6) < 1.5),
took AS (SELECT *, (user_id // 24) % 4 AS c, o % 5 AS ro, d % 5 AS rd, o // 5 AS co, d // 5 AS cd FROM att WHERE stays),
torn AS (SELECT t.*, EXISTS (SELECT 1 FROM removed r WHERE r.event_id = t.event_id AND r.line = CASE WHEN c = 2 THEN ro ELSE rd END AND r.u % 5 = r.line
    AND least(r.u, r.v) // 5 >= least(co, cd) AND least(r.u, r.v) // 5 < greatest(co, cd)) AS cut FROM took t),
seen AS (SELECT event_id, user_id, day, o, d, minutes, CASE WHEN ro = rd THEN 'B' || 2 * ro WHEN co = cd THEN 'B' || (2 * co + 1) WHEN c = 0 OR c = 2 AND cut THEN 'B' || 2 * ro || '>B' || (2 * cd + 1)
    WHEN c = 1 OR c = 3 AND cut THEN 'B' || (2 * co + 1) || '>B' || 2 * rd WHEN c = 2 THEN 'R' || o || '-' || (5 * cd + ro) || '>B' || (2 * cd + 1) ELSE 'B' || (2 * co + 1) || '>R' || (5 * co + rd) || '-' || d END AS signature FROM torn),
real AS (SELECT DISTINCT event_id, o, d, signature FROM seen),
both_ AS (SELECT event_id, o, d, signature, coalesce(n_legs, len(string_split(signature, '>'))) AS n_legs, walk_m, rail_stops, bus_stops, lw, ls, (r.event_id IS NOT NULL)::INT AS label FROM cand FULL JOIN real r USING (event_id, o, d, signature)),
wait AS (SELECT event_id, o, d, signature, sum(CASE WHEN leg[1] = 'B' THEN 8 + leg[2:]::INT ELSE 6 END) AS w FROM (SELECT event_id, o, d, signature, unnest(string_split(signature, '>')) AS leg FROM both_) GROUP BY ALL),
five AS (SELECT event_id, o, d, signature, label, n_legs - 1.0::DOUBLE AS a, coalesce(rail_stops, 0) AS b, coalesce(bus_stops, 0) AS c, w::DOUBLE AS e, coalesce(walk_m, 0) AS f FROM both_ JOIN wait USING (event_id, o, d, signature)),
unit AS (SELECT event_id, o, d, signature, label, {", ".join(f"coalesce(({v} - min({v}) OVER z) / nullif(max({v}) OVER z - min({v}) OVER z, 0), 0) AS {v}" for v in "abcef")} FROM five WINDOW z AS (PARTITION BY event_id))"""

LEGS = f"""{ROUTES},
riders AS (SELECT event_id, t, count(*) FILTER (go) / 60.0::DOUBLE AS b, count(*) FILTER (NOT go) / 60.0::DOUBLE AS a FROM (SELECT event_id, o AS t, true AS go FROM past UNION ALL SELECT event_id, d, false FROM past) GROUP BY 1, 2),
cut AS (SELECT *, unnest(range(1, len(s) + 1)) AS k FROM (SELECT *, string_split(signature, '>') AS s FROM both_)),
at_ AS (SELECT *, s[k] AS own, s[k][1] = 'R' AS rail,
    CASE WHEN s[k][1] = 'R' THEN regexp_extract(s[k], '^R([0-9]+)-', 1)::INT WHEN k = 1 THEN o WHEN s[k - 1][1] = 'R' THEN regexp_extract(s[k - 1], '-([0-9]+)$', 1)::INT END AS go,
    CASE WHEN s[k][1] = 'R' THEN regexp_extract(s[k], '-([0-9]+)$', 1)::INT WHEN k = len(s) THEN d WHEN s[k + 1][1] = 'R' THEN regexp_extract(s[k + 1], '^R([0-9]+)-', 1)::INT END AS off FROM cut),
eight AS (SELECT t.*, coalesce(p.b, 0) AS b, coalesce(q.a, 0) AS a, CASE WHEN rail THEN 2 ELSE 2 + own[2:]::INT % 3 END AS wl, CASE WHEN rail THEN 6 ELSE 8 + own[2:]::INT END AS wh,
    (SELECT count(DISTINCT n.k) FROM near n WHERE n.s = t.go AND 'B' || n.k <> t.own) AS others
  FROM at_ t LEFT JOIN riders p ON p.event_id = t.event_id AND p.t = t.go LEFT JOIN riders q ON q.event_id = t.event_id AND q.t = t.off),
long AS (
  SELECT event_id, o, d, n_legs, (k - 1) * 8 + unnest(range(8)) AS i, unnest([wl, wh, coalesce(lw[k], 0), rail::INT, coalesce(ls[k], 0), b, a, others]::DOUBLE[]) AS v FROM eight
  UNION ALL SELECT e.event_id, e.o, e.d, n_legs, n_legs * 8 + unnest(range(3)), unnest([n_legs, b, d_normal]::DOUBLE[]) FROM eight e JOIN aff USING (event_id, o, d) WHERE k = 1),
stat AS (SELECT event_id, o, d, CASE n_legs WHEN 1 THEN 0 ELSE 33 END + i * 3 + unnest([0, 1, 2]) AS i, unnest([lo, me, hi]) AS x
  FROM (SELECT event_id, o, d, n_legs, i, min(v) AS lo, avg(v) AS me, max(v) AS hi FROM long GROUP BY 1, 2, 3, 4, 5))"""


def _with(ctes: str, body: str) -> str:
    return f"WITH RECURSIVE {ctes.strip()} {body}"


ORACLES = {
    "net_links": _with(NET, "SELECT u, v, line FROM links"),
    "hop_normal": _with(NET, "SELECT o, d, hops FROM hops"),
    "hop_normal_frontier": _with(NET, "SELECT o, d, hops FROM hops"),
    "hop_disrupted": _with(NET, "SELECT event_id, o, d, hops FROM dist WHERE event_id > 0"),
    "affected_ods": _with(NET, "SELECT * FROM aff"),
    "affected_ods_lambda10": _with(NET, "SELECT *, CASE WHEN d_disrupted IS NULL THEN 'cut' ELSE 'long' END AS kind FROM cmp WHERE d_disrupted IS NULL OR d_disrupted - d_normal > 10"),
    "major_events": _with(REPORTS, "SELECT event_id, day, slot, minutes FROM reports WHERE minutes >= 30 AND day % 7 NOT IN (0, 6)"),
    "event_summary": _with(TRIPS, f"""SELECT event_id, day, slot, minutes, (SELECT count(*) FROM removed r WHERE r.event_id = ev.event_id) AS removed_links,
        (SELECT count(*) FROM aff a WHERE a.event_id = ev.event_id) AS affected_pairs, (SELECT count(*) FROM aff a WHERE a.event_id = ev.event_id AND kind = 'cut') AS cut_pairs,
        (SELECT count(*) FROM reg r WHERE r.event_id = ev.event_id) AS regular_riders FROM ev WHERE event_id <= {MAIN_EVENTS}"""),
    "tap_trips": _with(TRIPS, "SELECT user_id, day, slot, o, d, round(minutes, 4) AS minutes FROM base"),
    "journeys_with_events": _with(TRIPS, "SELECT user_id, day, slot, o, d, round(minutes, 4) AS minutes, alternative FROM trips"),
    "od_counts": _with(TRIPS, "SELECT * FROM counts"),
    "dominant_od": _with(TRIPS, "SELECT event_id, user_id, o, d, m_h, total, n_od FROM dom"),
    "regulars_frequency": _with(TRIPS, "SELECT event_id, user_id, o, d, m_h, total FROM freq"),
    "regulars_final": _with(TRIPS, "SELECT * FROM reg"),
    "labels_commuters": _with(TRIPS, "SELECT * FROM lab"),
    "choice_summary": _with(TRIPS, "SELECT event_id, round(avg((stay_ratio < 0.5)::INT), 6) AS low_stay_share, round(avg((delay < 50)::INT), 6) AS short_delay_share, count(*) AS pairs FROM lab GROUP BY 1"),
    "event_share": _with(TRIPS, "SELECT event_id, count(*) AS pairs, round(count(*) / sum(count(*)) OVER (), 6) AS share FROM lab GROUP BY 1"),
    "mae_average_const": _with(TRIPS, "SELECT method, round(avg(ae), 6) AS mae_average FROM cerr GROUP BY 1"),
    "mae_worst_const": _with(TRIPS, "SELECT method, round(max(m), 6) AS mae_worst FROM (SELECT method, event_id, avg(ae) AS m FROM cerr GROUP BY ALL) GROUP BY 1"),
    "mae_average_rule": _with(ERR, "SELECT method, round(avg(ae), 6) AS mae_average FROM err GROUP BY 1"),
    "mae_worst_rule": _with(ERR, "SELECT method, round(max(m), 6) AS mae_worst FROM (SELECT method, event_id, avg(ae) AS m FROM err GROUP BY ALL) GROUP BY 1"),
    "error_profile": _with(ERR, "SELECT method, event_id, round(min(ae), 6) AS low, round(quantile_cont(ae, 0.25), 6) AS q1, round(quantile_cont(ae, 0.5), 6) AS median, round(quantile_cont(ae, 0.75), 6) AS q3, round(max(ae), 6) AS high, round(avg(ae), 6) AS mean FROM err GROUP BY 1, 2"),
    "stability_cdf": _with(ERR, 'SELECT method, round, "offset", round(cume_dist() OVER (PARTITION BY method ORDER BY "offset"), 6) AS share FROM off'),
    "voronoi_stops": _with(STOPS, "SELECT stop_id, first(k ORDER BY g, k) AS station_id FROM (SELECT stop_id, n_nationkey AS k, round((x - (1000 + 2000 * (n_nationkey // 5))) ** 2 + (y - (1000 + 2000 * (n_nationkey % 5))) ** 2, 6) AS g FROM stops, nation) GROUP BY 1"),
    "bus_rides": _with(STOPS, "SELECT a.service, a.stop_id AS board, b.stop_id AS alight, abs(a.seq - b.seq) AS n_stops FROM stops a JOIN stops b ON a.service = b.service AND a.seq <> b.seq"),
    "walk_edges": _with(STOPS, "SELECT a.stop_id, b.stop_id AS to_stop, round(sqrt((a.x - b.x) ** 2 + (a.y - b.y) ** 2), 4) AS metres FROM stops a JOIN stops b ON a.service <> b.service AND sqrt((a.x - b.x) ** 2 + (a.y - b.y) ** 2) < 500"),
    "filter_window": _with(TRIPS, "SELECT slot, count(*) AS n FROM trips WHERE slot BETWEEN 14 AND 17 AND NOT alternative GROUP BY 1"),
    "join_broadcast_star": _with(TRIPS, "SELECT o, d, count(*) AS n, count(DISTINCT user_id) AS users FROM base GROUP BY 1, 2"),
    "agg_hash": "SELECT l_returnflag, l_linestatus, count(*) AS n, round(sum(l_quantity), 2) AS sum_qty, round(avg(l_discount), 6) AS avg_disc, CAST(min(l_shipdate) AS DATE) AS first_ship FROM lineitem GROUP BY 1, 2",
    "agg_cube": "SELECT p_brand, p_size, grouping_id(p_brand, p_size) AS gid, count(*) AS n FROM part GROUP BY CUBE (p_brand, p_size)",
    "agg_percentile": "SELECT event_type, round(quantile_cont(value, 0.5), 6) AS median, round(stddev_samp(value), 6) AS sd FROM events GROUP BY 1",
    "join_asof": "SELECT e.event_id, e.user_id, epoch_us(s.ts) AS signup_us FROM events e ASOF LEFT JOIN (SELECT * FROM events WHERE event_type = 'signup') s ON e.user_id = s.user_id AND e.ts > s.ts WHERE e.event_type = 'error'",
    "win_session": "SELECT user_id, CAST(sum(gap) + 1 AS BIGINT) AS sessions, count(*) AS n FROM (SELECT user_id, CASE WHEN s - lag(s) OVER (PARTITION BY user_id ORDER BY s, event_id) > 1800 THEN 1 ELSE 0 END AS gap FROM (SELECT *, CAST(floor(epoch_us(ts) / 1000000) AS BIGINT) AS s FROM events)) GROUP BY 1",
    "win_share": _with(NET, "SELECT event_id, kind, count(*) AS n, round(count(*) / sum(count(*)) OVER (PARTITION BY event_id), 6) AS share FROM aff GROUP BY 1, 2"),
    "topk_per_group": "SELECT c_nationkey, o_custkey, n, r FROM (SELECT *, row_number() OVER (PARTITION BY c_nationkey ORDER BY n DESC, o_custkey) AS r FROM (SELECT o_custkey, count(*) AS n FROM orders GROUP BY 1) JOIN customer ON o_custkey = c_custkey) WHERE r <= 3",
    "set_intersect": _with(NET, "SELECT o, d FROM aff WHERE event_id = 1 INTERSECT SELECT o, d FROM aff WHERE event_id = 4"),
    "set_except": _with(NET, "SELECT o, d FROM aff WHERE event_id = 4 EXCEPT ALL SELECT o, d FROM aff WHERE event_id = 1"),
    "set_union": _with(NET, "SELECT o, d FROM aff WHERE event_id = 2 UNION SELECT o, d FROM aff WHERE event_id = 5"),
    "gen_sequence": _with(REPORTS, "SELECT event_id, CAST(unnest(range(slot, last_slot + 1)) AS INT) AS slot FROM (SELECT event_id, slot, slot + minutes // 30 - 1 AS last_slot FROM reports)"),
    "near_services": _with(STOPS, f"SELECT station_id, service, access FROM ({'SELECT n_nationkey AS station_id, service, round(min(sqrt((x - 1000 - 2000 * (n_nationkey // 5)) ** 2 + (y - 1000 - 2000 * (n_nationkey % 5)) ** 2)), 4) AS access FROM stops, nation WHERE sqrt((x - 1000 - 2000 * (n_nationkey // 5)) ** 2 + (y - 1000 - 2000 * (n_nationkey % 5)) ** 2) < 500 GROUP BY 1, 2'})"),
    "candidate_routes": _with(ROUTES, "SELECT * EXCLUDE (lw, ls) FROM cand"),
    "real_routes": _with(ROUTES, "SELECT event_id, user_id, o, d, signature FROM seen"),
    "journeys_linked": _with(ROUTES, "SELECT user_id, day, o, d, round(minutes, 4) AS minutes, signature, regexp_replace(signature, '[0-9-]+', '', 'g') AS pattern, len(string_split(signature, '>')) AS n_legs FROM seen"),
    "pattern_share": _with(ROUTES, """, p AS (SELECT regexp_replace(signature, '[0-9-]+', '', 'g') AS pattern, count(*) AS n FROM seen GROUP BY 1)
      SELECT pattern, n, round(n / sum(n) OVER (), 6) AS share, round(sum(n) OVER (ORDER BY n DESC, pattern ROWS UNBOUNDED PRECEDING) / sum(n) OVER (), 6) AS cumulative FROM p"""),
    "route_imbalance": _with(ROUTES, """SELECT event_id, count(walk_m) AS candidates, CAST(sum(label) AS BIGINT) AS real, count(*) FILTER (label = 1 AND walk_m IS NULL) AS outside, count(DISTINCT (o, d)) AS pairs,
      round(sum(label) / count(DISTINCT (o, d)), 6) AS real_per_pair FROM both_ GROUP BY 1"""),
    "route_similarity": _with(ROUTES, """SELECT u.event_id, u.o, u.d, u.signature, u.label, round(coalesce(max(CASE WHEN r.event_id IS NULL THEN 0 ELSE coalesce((u.a * r.a + u.b * r.b + u.c * r.c + u.e * r.e + u.f * r.f)
        / nullif(sqrt((u.a * u.a + u.b * u.b + u.c * u.c + u.e * u.e + u.f * u.f) * (r.a * r.a + r.b * r.b + r.c * r.c + r.e * r.e + r.f * r.f)), 0), 0) END), 0), 6) AS similarity
      FROM unit u LEFT JOIN unit r ON r.label = 1 AND r.event_id = u.event_id AND r.o = u.o AND r.d = u.d GROUP BY 1, 2, 3, 4, 5"""),
    "features_event": _with(NET, """, lines AS (SELECT event_id, count(*) AS n, max((line = 0)::INT) AS l0, max((line = 1)::INT) AS l1, max((line = 2)::INT) AS l2, max((line = 3)::INT) AS l3, max((line = 4)::INT) AS l4 FROM removed GROUP BY 1),
      hit AS (SELECT DISTINCT event_id, unnest([u, v]) AS t FROM removed),
      gap AS (SELECT event_id, s, min(h) AS g FROM hit JOIN (SELECT o AS s, d AS t, hops AS h FROM hops UNION ALL SELECT n_nationkey, n_nationkey, 0 FROM nation) USING (t) GROUP BY 1, 2)
      SELECT a.event_id, o, d, concat_ws(',', slot, n, count(*) OVER (PARTITION BY a.event_id), l0, l1, l2, l3, l4, o // 5, o % 5, d // 5, d % 5, d_normal, p.g, q.g) AS f
      FROM aff a JOIN lines USING (event_id) JOIN ev USING (event_id) LEFT JOIN gap p ON p.event_id = a.event_id AND p.s = o LEFT JOIN gap q ON q.event_id = a.event_id AND q.s = d"""),
    "stream_boardings_batch": "SELECT CAST(epoch(time_bucket(INTERVAL 30 MINUTES, ts)) AS BIGINT) AS start_s, CAST(json_extract_string(props, '$.k') AS INT) % 25 AS stop, count(*) AS n FROM events WHERE event_type IN ('click', 'view') GROUP BY 1, 2",
}

ORACLES |= surrounding(_with, NET, TRIPS, ERR, STOPS)
ORACLES["stream_boardings"] = ORACLES["stream_boardings_batch"]
ORACLES["features_event"] = f"SELECT a.event_id, a.o, a.d, a.f || ',' || b.touched AS f FROM ({ORACLES['features_event']}) a JOIN ({ORACLES['affected_on_path']}) b ON a.event_id = b.event_id AND a.o = b.o AND a.d = b.d"


def _top(n: int) -> str:
    by = "regexp_replace(signature, '[0-9-]+', '', 'g')"
    return _with(ROUTES, f"SELECT event_id, o, d, signature FROM cand WHERE {by} IN (SELECT {by} AS p FROM seen GROUP BY 1 ORDER BY count(*) DESC, p LIMIT {n})")


def _walked(metres: int) -> str:
    return f"SELECT {metres} AS metres, * FROM ({_with(ROUTES.replace('< 500', f'< {metres}'), 'SELECT event_id, count(*) AS n FROM cand GROUP BY 1')})"


ORACLES |= {
    "candidates_top7": _top(7),
    "candidates_top2": _top(2),
    "learned_limits": _with(ROUTES, "SELECT count(*) AS journeys, round(quantile_cont(lw[2], 0.95), 6) AS walk_limit, round(quantile_cont(detour, 0.95), 6) AS detour_limit FROM seen JOIN cand USING (event_id, o, d, signature)"),
    "sweep_detour": _with(ROUTES, "SELECT event_id, count(*) FILTER (x < 1.1) AS below_1_1, count(*) FILTER (x < 1.25) AS below_1_25, count(*) FILTER (x < 1.5) AS below_1_5, count(*) AS below_2_0 FROM (SELECT event_id, round(ride / (d_normal * 2000), 6) AS x FROM found) WHERE x < 2 GROUP BY 1"),
    "sweep_walk": f"{_walked(300)} UNION ALL {_walked(500)}",
    "sweep_trim": _with(TRIPS, "SELECT cut, event_id, count(*) AS riders FROM (SELECT event_id, row_number() OVER (PARTITION BY event_id, m_h ORDER BY entropy DESC, user_id DESC) AS r, count(*) OVER (PARTITION BY event_id, m_h) AS c FROM freq), (SELECT unnest([0.0, 0.25, 0.5]::DOUBLE[]) AS cut) WHERE r > floor(cut * c) GROUP BY 1, 2"),
    "sweep_min_trips": _with(TRIPS, f"SELECT event_id, {', '.join(f'count(*) FILTER (m_h >= greatest(total * 0.5, {e})) AS eps_{e}' for e in (2, 5, 10))} FROM dom GROUP BY 1"),
    "trip_regions": _with(STOPS, """, cell AS (SELECT stop_id, first(k ORDER BY g, k) AS s FROM (SELECT stop_id, n_nationkey AS k, round((x - (1000 + 2000 * (n_nationkey // 5))) ** 2 + (y - (1000 + 2000 * (n_nationkey % 5))) ** 2, 6) AS g FROM stops, nation) GROUP BY 1)
      SELECT p.s AS o, q.s AS d, count(*) AS rides FROM stops a JOIN stops b ON a.service = b.service AND a.seq <> b.seq JOIN cell p ON p.stop_id = a.stop_id JOIN cell q ON q.stop_id = b.stop_id GROUP BY 1, 2"""),
    "affected_riders": _with(TRIPS, "SELECT event_id, user_id, o, d, kind FROM reg JOIN aff USING (event_id, o, d)"),
    "event_table": _with(TRIPS, f"""SELECT event_id, day, slot, minutes, (SELECT string_agg(l, ',' ORDER BY l) FROM (SELECT DISTINCT line::VARCHAR AS l FROM removed r WHERE r.event_id = ev.event_id)) AS lines, (SELECT count(*) FROM removed r WHERE r.event_id = ev.event_id) AS removed_links,
      (SELECT count(DISTINCT user_id) FROM counts c JOIN aff a USING (event_id, o, d) WHERE c.event_id = ev.event_id) AS affected_riders, (SELECT count(*) FROM reg r JOIN aff a USING (event_id, o, d) WHERE r.event_id = ev.event_id) AS regular_riders FROM ev WHERE event_id <= {MAIN_EVENTS}"""),
    "station_riders": _with(LEGS, "SELECT event_id, t AS station, round(b, 6) AS boardings, round(a, 6) AS alightings FROM riders"),
    "leg_points": _with(LEGS, "SELECT p.event_id, p.o, p.d, n.i, round(coalesce(x, 0), 9) AS x FROM (SELECT DISTINCT event_id, o, d FROM both_) p CROSS JOIN (SELECT unnest(range(90)) AS i) n LEFT JOIN stat s ON s.event_id = p.event_id AND s.o = p.o AND s.d = p.d AND s.i = n.i"),
}
