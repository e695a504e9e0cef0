"""Streaming queries, drained and compared with the same batch aggregate."""

from __future__ import annotations

from ..queries import query
from ..streaming import events

query("stream_tumbling", "SELECT CAST(epoch(time_bucket(INTERVAL 1 HOUR, ts)) AS BIGINT) AS start_s, event_type, count(*) AS n FROM events GROUP BY 1, 2")(lambda s, d: events.tumbling(s, d))
query("stream_sliding", "SELECT CAST(epoch(time_bucket(INTERVAL 15 MINUTE, ts)) AS BIGINT) - o * 900 AS start_s, event_type, count(*) AS n FROM events, (VALUES (0), (1), (2), (3)) AS t(o) GROUP BY 1, 2")(lambda s, d: events.tumbling(s, d, "1 hour", "15 minutes"))
query("stream_dedupe", "SELECT event_id, user_id FROM events")(lambda s, d: events.deduplicated(s, d))
query("stream_static_join", "SELECT c_mktsegment, count(*) AS n FROM events JOIN customer ON user_id = c_custkey GROUP BY c_mktsegment")(lambda s, d: events.static_join(s, d))
query("stream_degrees", "SELECT event_type, count(*) AS n FROM events GROUP BY event_type")(lambda s, d: events.running_degrees(s, d))
