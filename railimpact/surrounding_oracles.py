"""DuckDB twins of the queries in surrounding.py."""

from __future__ import annotations

TABLES = "region nation customer supplier part orders lineitem events documents embeddings pages benchmark labels conversations".split()
_DAYS = "(SELECT count(*) FROM range(greatest(0, e.day - 60), e.day) t(x) WHERE x % 7 NOT IN (0, 6))"


def oracles(with_, net: str, trips: str, err: str, stops: str) -> dict[str, str]:
    """SQL by query name; with_(ctes, body) prefixes common tables of the fixture network."""
    paths = f"""{net}, path(o, d, p) AS (
        SELECT u, v, [u, v] FROM links UNION SELECT path.o, v, list_append(p, v) FROM path JOIN links ON u = path.d JOIN hops h ON h.o = path.o AND h.d = v AND h.hops = len(p)),
      best AS (SELECT path.o, path.d, min(p) AS p FROM path JOIN hops h ON h.o = path.o AND h.d = path.d AND h.hops = len(p) - 1 GROUP BY 1, 2)"""
    daily = f"{trips}, nd AS (SELECT event_id, {_DAYS} AS k FROM ev e), daily AS (SELECT p.event_id, o, d, round(count(*) / max(k), 6) AS daily FROM past p JOIN nd USING (event_id) GROUP BY 1, 2, 3)"
    sx, sy = "(1000 + 2000 * (n_nationkey // 5))", "(1000 + 2000 * (n_nationkey % 5))"
    return {
        "scan_all_tables": " UNION ALL ".join(f"SELECT '{t}' AS name, count(*) AS n FROM {t}" for t in TABLES),
        "scan_pruned": "SELECT l_returnflag, count(*) AS n, round(sum(l_quantity), 2) AS quantity FROM lineitem WHERE l_shipdate >= TIMESTAMP '1996-01-01' GROUP BY 1",
        "scan_csv": "SELECT * FROM nation",
        "scan_json": "SELECT o_orderstatus, count(*) AS n, round(sum(o_totalprice), 2) AS total FROM orders GROUP BY 1",
        "scan_orc": "SELECT * FROM supplier",
        "scan_text": with_(net, "SELECT e.event_id, e.day, e.slot, e.minutes, string_agg(DISTINCT r.line::VARCHAR, '+' ORDER BY r.line::VARCHAR) AS lines FROM ev e JOIN removed r USING (event_id) GROUP BY ALL"),
        "inline_values": "SELECT kind, count(*) AS n, round(sum(l_quantity), 2) AS quantity FROM lineitem JOIN (VALUES ('R', 'returned'), ('A', 'accepted'), ('N', 'neither')) t(code, kind) ON l_returnflag = code GROUP BY 1",
        "sink_partitioned": "SELECT p_brand, p_type, count(*) AS n FROM part WHERE p_brand = 'Brand#13' GROUP BY 1, 2",
        "sink_bucketed": "SELECT c_nationkey, count(*) AS n FROM orders JOIN customer ON o_custkey = c_custkey GROUP BY 1",
        "filter_rlike": "SELECT p_partkey, p_name FROM part WHERE regexp_matches(p_name, '^c.*t$')",
        "filter_in": "SELECT o_orderpriority, count(*) AS n FROM orders WHERE o_orderpriority IN ('1-URGENT', '3-MEDIUM') GROUP BY 1",
        "filter_null_safe": with_(net, "SELECT x.event_id, count(*) AS n FROM hops h LEFT JOIN (SELECT * FROM dist WHERE event_id > 0) x ON x.o = h.o AND x.d = h.d WHERE x.hops IS DISTINCT FROM h.hops GROUP BY 1"),
        "project_case": "SELECT c_custkey, CASE WHEN c_acctbal < 0 THEN 'owes' WHEN c_acctbal < 5000 THEN 'some' ELSE 'much' END AS standing FROM customer",
        "project_try": "SELECT event_id, round(1.0::DOUBLE / nullif(floor(value) % 7, 0), 6) AS ratio, TRY_CAST(event_type AS INT) AS number FROM events",
        "join_sort_merge": "SELECT o_orderpriority, count(*) AS n, round(sum(l_quantity), 2) AS quantity FROM lineitem JOIN orders ON l_orderkey = o_orderkey GROUP BY 1",
        "join_shuffle_hash": "SELECT o_orderstatus, count(*) AS n, count(DISTINCT o_custkey) AS users FROM lineitem JOIN orders ON l_orderkey = o_orderkey GROUP BY 1",
        "join_range_lookback": with_(trips, "SELECT event_id, count(*) AS n, min(day) AS first_day, max(day) AS last_day FROM past GROUP BY 1"),
        "join_interval": "SELECT a.user_id, a.event_id AS first_id, b.event_id AS next_id FROM events a JOIN events b ON a.user_id = b.user_id AND b.ts > a.ts AND b.ts <= a.ts + INTERVAL 30 MINUTES",
        "join_semi": "SELECT c_custkey FROM customer WHERE EXISTS (SELECT 1 FROM orders WHERE o_custkey = c_custkey AND o_totalprice > 400000)",
        "join_anti": with_(net, "SELECT o, d FROM aff a WHERE event_id = 4 AND NOT EXISTS (SELECT 1 FROM aff b WHERE b.event_id = 1 AND b.o = a.o AND b.d = a.d)"),
        "join_full_outer": with_(trips, "SELECT o, d, normal, disrupted FROM (SELECT o, d, count(*) AS normal FROM trips WHERE NOT alternative GROUP BY 1, 2) FULL JOIN (SELECT o, d, count(*) AS disrupted FROM trips WHERE alternative GROUP BY 1, 2) USING (o, d)"),
        "join_cross": with_(net, "SELECT event_id, n_nationkey AS station_id FROM ev, nation WHERE event_id <= 6"),
        "join_lateral": with_(stops, f"SELECT stop_id, station_id FROM (SELECT stop_id, n_nationkey AS station_id, row_number() OVER (PARTITION BY stop_id ORDER BY round(({sx} - x) * ({sx} - x) + ({sy} - y) * ({sy} - y), 6), n_nationkey) AS r FROM stops, nation) WHERE r <= 2"),
        "join_left_null": with_(net, "SELECT event_id, count(*) AS n FROM aff WHERE kind = 'cut' GROUP BY 1"),
        "agg_distinct": "SELECT o_orderpriority, count(DISTINCT o_custkey) AS users FROM orders GROUP BY 1",
        "agg_grouping_sets": "SELECT p_brand, p_size, grouping_id(p_brand, p_size) AS gid, count(*) AS n FROM part GROUP BY GROUPING SETS ((p_brand, p_size), (p_brand), ())",
        "agg_rollup": "SELECT l_returnflag, l_linestatus, grouping_id(l_returnflag, l_linestatus) AS gid, count(*) AS n FROM lineitem GROUP BY ROLLUP (l_returnflag, l_linestatus)",
        "agg_pivot": with_(net, "SELECT event_id, " + ", ".join(f"count(*) FILTER (WHERE line = {k}) AS line{k}" for k in range(6)) + " FROM removed GROUP BY 1"),
        "agg_filter_clause": "SELECT l_linestatus, count(*) FILTER (WHERE l_returnflag = 'R') AS returned, round(sum(l_quantity) FILTER (WHERE l_discount > 0.05), 2) AS cheap FROM lineitem GROUP BY 1",
        "agg_max_by": "SELECT o_custkey, first(o_orderkey ORDER BY o_totalprice DESC, o_orderkey) AS o_orderkey FROM orders GROUP BY 1",
        "agg_mode": "SELECT user_id, first(event_type ORDER BY n DESC, event_type) AS mode FROM (SELECT user_id, event_type, count(*) AS n FROM events GROUP BY 1, 2) GROUP BY 1",
        "agg_collect_sorted": "SELECT p_type, string_agg(p_size::VARCHAR, ',' ORDER BY p_size) AS sizes FROM (SELECT DISTINCT p_type, p_size FROM part) GROUP BY 1",
        "agg_stats": "SELECT l_returnflag, round(stddev_samp(l_quantity), 3) AS sd, round(corr(l_quantity, l_extendedprice), 6) AS corr, round(regr_slope(l_extendedprice, l_quantity), 3) AS slope, round(covar_pop(l_quantity, l_discount), 3) AS cov FROM lineitem GROUP BY 1",
        "agg_two_level": with_(daily, "SELECT * FROM daily"),
        "agg_elementwise": "SELECT label, place, round(min(x), 5) AS min, round(max(x), 5) AS max, round(avg(x), 5) AS avg FROM (SELECT label, i - 1 AS place, embedding[i]::DOUBLE AS x FROM embeddings, range(1, 9) t(i)) GROUP BY 1, 2",
        "agg_outer_product": "SELECT " + ", ".join(f"round(sum(embedding[{i + 1}]::DOUBLE * embedding[{j + 1}]::DOUBLE), 4) AS s{i}{j}" for i in range(4) for j in range(i, 4)) + " FROM embeddings",
        "win_rank": "SELECT p_partkey, row_number() OVER (PARTITION BY p_brand ORDER BY p_size, p_partkey) AS rn, rank() OVER (PARTITION BY p_brand ORDER BY p_size) AS rk, dense_rank() OVER (PARTITION BY p_brand ORDER BY p_size) AS dr FROM part",
        "win_percent": with_(err, "SELECT method, event_id, round, o, d, round(percent_rank() OVER w, 6) AS pr, round(cume_dist() OVER w, 6) AS cd, ntile(4) OVER w AS q FROM err WINDOW w AS (PARTITION BY method ORDER BY ae, event_id, round, o, d)"),
        "win_lag_gap": "SELECT event_id, epoch_us(ts) - lag(epoch_us(ts)) OVER (PARTITION BY user_id ORDER BY ts, event_id) AS gap_us FROM events",
        "win_running_rows": "SELECT o_orderkey, round(sum(o_totalprice) OVER (PARTITION BY o_custkey ORDER BY o_orderdate, o_orderkey ROWS UNBOUNDED PRECEDING), 2) AS so_far FROM orders",
        "win_rolling_range": "SELECT o_orderpriority, day, CAST(sum(n) OVER (PARTITION BY o_orderpriority ORDER BY day RANGE BETWEEN 6 PRECEDING AND CURRENT ROW) AS BIGINT) AS week FROM (SELECT o_orderpriority, date_diff('day', DATE '1990-01-01', CAST(o_orderdate AS DATE)) AS day, count(*) AS n FROM orders GROUP BY 1, 2)",
        "win_first_last": "SELECT event_id, first_value(event_type) OVER w AS f, last_value(event_type) OVER w AS l, nth_value(event_type, 2) OVER w AS second FROM events WINDOW w AS (PARTITION BY user_id ORDER BY ts, event_id ROWS BETWEEN UNBOUNDED PRECEDING AND UNBOUNDED FOLLOWING)",
        "sort_limit": "SELECT o_orderkey, o_totalprice FROM orders ORDER BY o_totalprice DESC, o_orderkey LIMIT 20",
        "sort_within": "SELECT * FROM nation",
        "set_union_all": with_(net, "SELECT o FROM aff WHERE event_id = 1 UNION ALL SELECT o FROM aff WHERE event_id = 2"),
        "set_intersect_all": with_(net, "SELECT o FROM aff WHERE event_id = 1 INTERSECT ALL SELECT o FROM aff WHERE event_id = 4"),
        "set_except_all": with_(net, "SELECT o FROM aff WHERE event_id = 4 EXCEPT ALL SELECT o FROM aff WHERE event_id = 6"),
        "fn_string": "SELECT p_partkey, split_part(p_name, ' ', 1) AS head, regexp_extract(p_brand, '#([0-9]+)', 1) AS digits, p_type || '-' || lpad(p_size::VARCHAR, 3, '0') AS code, translate(p_name, 'aeiou', 'AEIOU') AS loud, levenshtein(p_name, 'cold widget') AS edits FROM part",
        "fn_date": "SELECT o_orderkey, isodow(o_orderdate) - 1 AS weekday, CAST(date_trunc('month', o_orderdate) AS DATE) AS month, CAST(o_orderdate AS DATE) + 60 AS later, date_diff('day', DATE '1995-01-01', CAST(o_orderdate AS DATE)) AS day FROM orders",
        "fn_math": with_(stops, "SELECT stop_id, round(sqrt(x * x + y * y), 4) AS far, round(ln(1 + x), 6) AS ln, greatest(x, y) AS most, stop_id % 7 AS m, round(2 * 6371000 * asin(sqrt(sin(y / 6371000 / 2) ** 2 + cos(y / 6371000) * sin(x / 6371000 / 2) ** 2)), 3) AS globe FROM stops"),
        "fn_array": "WITH v AS (SELECT vec_id, list_transform(embedding[1:6], lambda x: CAST(floor(x * 100::FLOAT) AS BIGINT)) AS a FROM embeddings) SELECT vec_id, array_to_string(list_filter(a, lambda x: x > 0), ',') AS positive, CAST(list_sum(a) AS BIGINT) AS total, len(list_filter(a, lambda x: x > 20)) > 0 AS large, array_to_string(list_sort(a), ',') AS ordered FROM v",
        "fn_json": "SELECT event_id, CAST(json_extract_string(props, '$.k') AS INT) AS k, CAST(json_extract_string(props, '$.k') AS INT) AS k2 FROM events",
        "fn_map": "SELECT event_id, concat_ws(',', CASE WHEN CAST(json_extract_string(props, '$.k') AS INT) > 50 THEN 'k' END, CASE WHEN floor(value) > 50 THEN 'v' END) AS large FROM events",
        "fn_decimal": "SELECT o_orderstatus, CAST(sum(CAST(o_totalprice AS DECIMAL(18, 2))) AS DOUBLE) AS total FROM orders GROUP BY 1",
        "fn_vector": "WITH v AS (SELECT vec_id, list_transform(embedding, lambda x: x::DOUBLE) AS v FROM embeddings), n AS (SELECT q.vec_id AS q, v.vec_id, round(list_dot_product(v.v, q.v) / (sqrt(list_dot_product(v.v, v.v)) * sqrt(list_dot_product(q.v, q.v))), 6) AS cosine FROM v JOIN v q ON q.vec_id % 50 = 0 AND q.vec_id <> v.vec_id), r AS (SELECT *, row_number() OVER (PARTITION BY q ORDER BY cosine DESC, vec_id) AS r FROM n) SELECT * FROM r WHERE r <= 5",
        "sample_congruential": "SELECT o_orderkey FROM orders WHERE (o_orderkey * 7919) % 1000 < 50",
        "dq_duplicates": "SELECT l_orderkey, l_linenumber, count(*) AS n FROM lineitem GROUP BY 1, 2 HAVING count(*) > 1",
        "dq_unknown_stop": "SELECT c_custkey FROM customer WHERE c_nationkey + 4 NOT IN (SELECT n_nationkey FROM nation)",
        "dq_profile": "SELECT count(*) AS n, " + ", ".join(f"count(*) - count({k}) AS null_{k}" for k in ("event_id", "ts", "user_id", "event_type", "value", "props")) + ", min(value) AS low, max(value) AS high FROM events",
        "gen_posexplode": "SELECT p_partkey, i - 1 AS place, w[i] AS word FROM (SELECT p_partkey, string_split(p_name, ' ') AS w FROM part), range(1, 30) t(i) WHERE i <= len(w)",
        "stretch_components": with_(f"{net}, grow(event_id, a, b) AS (SELECT event_id, u, u FROM removed UNION SELECT g.event_id, g.a, r.v FROM grow g JOIN removed r ON r.event_id = g.event_id AND r.u = g.b)", "SELECT event_id, (SELECT count(*) FROM removed r WHERE r.event_id = x.event_id) AS n_links, count(DISTINCT low) AS stretches FROM (SELECT event_id, a, min(b) AS low FROM grow GROUP BY 1, 2) x GROUP BY 1"),
        "shortest_paths": with_(paths, "SELECT o, d, array_to_string(p, '>') AS path FROM best"),
        "affected_on_path": with_(paths, "SELECT a.event_id, a.o, a.d, (SELECT count(DISTINCT s) FROM (SELECT unnest([u, v]) AS s, event_id FROM removed) z WHERE z.event_id = a.event_id AND list_contains(best.p, s)) AS touched FROM aff a JOIN best ON best.o = a.o AND best.d = a.d"),
        "working_days": with_(net, "SELECT event_id, day FROM ev WHERE day % 7 NOT IN (0, 6)"),
        "normal_ridership": with_(daily, "SELECT * FROM daily"),
        "normal_minutes": with_(trips, "SELECT a.event_id, a.o, a.d, round(coalesce(t_nor, 4 + 2.5 * d_normal), 4) AS minutes, t_nor IS NOT NULL AS observed FROM aff a LEFT JOIN nor USING (event_id, o, d)"),
        "labels_ridership": with_(daily, """, now AS (SELECT e.event_id, t.o, t.d, count(*) AS n FROM trips t JOIN ev e ON t.day = e.day AND t.slot BETWEEN e.slot AND e.last_slot WHERE t.alternative AND e.event_id <= 6 GROUP BY ALL)
            SELECT event_id, o, d, daily, coalesce(n, 0) AS disrupted, round(coalesce(n, 0) / daily, 5) AS stay_ratio FROM daily JOIN (SELECT event_id, o, d FROM aff) USING (event_id, o, d) LEFT JOIN now USING (event_id, o, d)"""),
        "rider_choices": with_(trips, """, j AS (SELECT e.event_id, t.user_id, t.o, t.d, t.alternative, t.slot <= e.last_slot AS during FROM trips t JOIN ev e ON t.day = e.day AND t.slot >= e.slot)
            SELECT event_id, choice, count(*) AS riders FROM (SELECT r.event_id, r.user_id, CASE
              WHEN EXISTS (SELECT 1 FROM j WHERE j.event_id = r.event_id AND j.user_id = r.user_id AND j.o = r.o AND j.d = r.d AND j.alternative AND j.during) THEN 'stay'
              WHEN EXISTS (SELECT 1 FROM j WHERE j.event_id = r.event_id AND j.user_id = r.user_id AND j.o = r.o AND j.d = r.d AND NOT j.alternative AND NOT j.during) THEN 'wait'
              WHEN EXISTS (SELECT 1 FROM j WHERE j.event_id = r.event_id AND j.user_id = r.user_id AND j.during) THEN 'mixed' ELSE 'leave' END AS choice
              FROM reg r JOIN (SELECT event_id, o, d FROM aff) a USING (event_id, o, d)) GROUP BY 1, 2"""),
        "stability_spread": with_(err, 'SELECT method, round(stddev_samp("offset"), 6) AS sd, round(quantile_cont("offset", 0.75) - quantile_cont("offset", 0.25), 6) AS iqr FROM off GROUP BY 1'),
        "affected_by_limit": with_(net, "SELECT event_id, extra, count(*) AS n FROM cmp, (VALUES (0), (1), (2), (4), (6), (10)) t(extra) WHERE d_disrupted IS NULL OR d_disrupted - d_normal > extra GROUP BY 1, 2"),
        "stream_sliding_batch": "SELECT CAST(epoch(time_bucket(INTERVAL 15 MINUTES, ts)) AS BIGINT) - 900 * i AS start_s, CAST(json_extract_string(props, '$.k') AS INT) % 25 AS stop, count(*) AS n FROM events, range(0, 4) t(i) WHERE event_type IN ('click', 'view') GROUP BY 1, 2",
        "stream_sessions_batch": """WITH g AS (SELECT user_id, ts, event_id, CASE WHEN ts >= lag(ts) OVER (PARTITION BY user_id ORDER BY ts, event_id) + INTERVAL 45 MINUTES THEN 1 ELSE 0 END AS gap FROM events),
            s AS (SELECT user_id, ts, sum(gap) OVER (PARTITION BY user_id ORDER BY ts, event_id) AS k FROM g)
            SELECT user_id, CAST(floor(epoch_us(min(ts)) / 1000000) AS BIGINT) AS start_s, count(*) AS n FROM s GROUP BY user_id, k""",
        "stream_distinct_taps": "SELECT DISTINCT event_id, user_id FROM events",
    }
