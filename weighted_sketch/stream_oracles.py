"""DuckDB SQL for the stream queries: the same sketches over all rows at once."""

from __future__ import annotations

from .oracles import EVENTS, S, dense, shown, steps, total

SQL: dict[str, str] = {}
for _name in ("stream_sketch_final", "stream_replay_batches"):
    SQL[_name] = f"WITH RECURSIVE el AS (SELECT DISTINCT set_id, elem, weight FROM ({EVENTS})), {steps('SELECT DISTINCT elem, weight FROM el', S)} SELECT el.set_id, pos AS k, round(min(x) * 1e9, 3) AS v_nano FROM steps JOIN el USING (elem) WHERE k > 0 GROUP BY ALL"
SQL["stream_stateful_sketch"] = SQL["stream_sketch_final"]
SQL["stream_dense_aggregation"] = shown(dense(EVENTS, S))
_day = lambda sets: f"SELECT {sets} AS set_id, event_id AS elem, value AS weight FROM events WHERE value > 0"
SQL["stream_window_sketch"] = total(dense(_day("event_type || '/' || strftime(date_trunc('day', ts), '%Y-%m-%d %H:%M')"), S), S)
SQL["stream_sliding_panes"] = SQL["stream_panes_merged"] = total(dense(_day("unnest([event_type || '/' || strftime(date_trunc('day', ts), '%Y-%m-%d %H:%M'), event_type || '/' || strftime(date_trunc('day', ts) - INTERVAL 1 DAY, '%Y-%m-%d %H:%M')])"), S), S)
SQL["stream_session_sketch"] = """WITH e AS (SELECT user_id, ts, value, CASE WHEN ts - lag(ts) OVER (PARTITION BY user_id ORDER BY ts) < INTERVAL 1 HOUR THEN 0 ELSE 1 END AS new FROM events WHERE value > 0),
s AS (SELECT *, sum(new) OVER (PARTITION BY user_id ORDER BY ts) AS session FROM e)
SELECT user_id, strftime(min(ts), '%Y-%m-%d %H:%M:%S') AS start, count(*) AS events, round(sum(value), 2) AS value FROM s GROUP BY user_id, session"""
SQL["stream_late_rows"] = total(dense(_day("event_type || '/' || strftime(TIMESTAMP '1970-01-01' + INTERVAL 1 DAY * (10 * (datediff('day', DATE '1970-01-01', ts::DATE) // 10)), '%Y-%m-%d')"), S), S)
SQL["stream_dedup"] = "SELECT event_type AS set_id, count(*) AS events FROM events WHERE value > 0 GROUP BY 1"
SQL["stream_stream_join"] = "SELECT c.event_id AS c_id, p.event_id AS p_id FROM events c JOIN events p ON c.user_id = p.user_id AND c.event_type = 'click' AND p.event_type = 'purchase' AND p.ts >= c.ts AND p.ts <= c.ts + INTERVAL 1 HOUR"
_ascending = "SELECT 'all' AS set_id, event_id AS elem, event_id + 1.0::DOUBLE AS weight FROM events"
SQL["generated_stream_total"] = f"SELECT set_id, round({S - 1} / sum(v) / (SELECT sum(weight) FROM (SELECT DISTINCT elem, weight FROM ({_ascending}))), 6) AS ratio FROM ({dense(_ascending, S)}) GROUP BY set_id"
SQL["generated_source"] = "SELECT count(*) AS n, sum(event_id + 1)::DOUBLE AS weight, min(event_id) AS low, max(event_id) AS high FROM events"
