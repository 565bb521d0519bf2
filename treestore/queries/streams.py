"""Streaming queries, run to the end of the events table."""

from __future__ import annotations

from treestore.streaming import ingest

QUERIES = {
    "stream_append": ingest.append_index,
    "stream_window": ingest.tumbling,
    "stream_sliding": lambda s, d: ingest.tumbling(s, d, "2 days", "1 day"),
    "stream_session": ingest.sessions,
    "stream_dedup": ingest.deduplicated,
    "stream_static_join": ingest.joined,
    "stream_keyed_blocks": ingest.keyed_blocks,
}
FIELD = "SELECT '{}' AS name, CAST(3 AS INT) AS depth, count(*) AS n_ext FROM events GROUP BY event_type"
ORACLES = {
    "stream_append": "SELECT event_type AS name, CAST(2 AS INT) AS depth, count(*) AS n_ext FROM events GROUP BY event_type UNION ALL " + " UNION ALL ".join(FIELD.format(f) for f in ingest.FIELDS),
    "stream_window": "SELECT strftime(date_trunc('day', ts), '%Y-%m-%d %H:%M:%S') AS start, event_type, count(*) AS n, CAST(sum(CAST(value AS DECIMAL(18,2))) AS DOUBLE) AS total FROM events GROUP BY 1, 2",
    "stream_sliding": "SELECT strftime(s, '%Y-%m-%d %H:%M:%S') AS start, event_type, count(*) AS n, CAST(sum(CAST(value AS DECIMAL(18,2))) AS DOUBLE) AS total FROM (SELECT event_type, value, unnest([date_trunc('day', ts), date_trunc('day', ts) - INTERVAL 1 DAY]) AS s FROM events) GROUP BY 1, 2",
    "stream_session": "WITH g AS (SELECT user_id, ts, CASE WHEN ts < lag(ts) OVER (PARTITION BY user_id ORDER BY ts, event_id) + INTERVAL 6 HOUR THEN 0 ELSE 1 END AS n FROM events), s AS (SELECT user_id, ts, sum(n) OVER (PARTITION BY user_id ORDER BY ts ROWS UNBOUNDED PRECEDING) AS k FROM g) SELECT user_id, strftime(date_trunc('second', min(ts)), '%Y-%m-%d %H:%M:%S') AS start, count(*) AS n FROM s GROUP BY user_id, k",
    "stream_dedup": "SELECT event_type, CAST(count(*) AS BIGINT) AS n FROM events GROUP BY event_type",
    "stream_static_join": "SELECT event_type, CAST(2 AS INT) AS depth, count(*) AS n FROM events GROUP BY event_type",
    "stream_keyed_blocks": "SELECT event_type, CAST(b AS BIGINT) AS block_no, CAST(least(100, n - 100 * b) AS BIGINT) AS n_rec FROM (SELECT event_type, n, unnest(range((n + 99) // 100)) AS b FROM (SELECT event_type, count(*) AS n FROM events GROUP BY event_type))",
}
