"""Batch twins of the windowed counts, with their SQL."""

from __future__ import annotations

from pyspark.sql import functions as F

from ..sources.tables import load
from .events import windowed_counts

QUERIES, ORACLES = {}, {}
_SLIDE = "SELECT time_bucket(INTERVAL 15 MINUTE, ts) - i * INTERVAL 15 MINUTE AS start, event_type FROM events, range(0, 4) AS t(i)"
for _kind, _sql in (
    ("tumbling", "SELECT time_bucket(INTERVAL 1 HOUR, ts) AS start, time_bucket(INTERVAL 1 HOUR, ts) + INTERVAL 1 HOUR AS \"end\", event_type, count(*) AS n FROM events GROUP BY ALL"),
    ("sliding", f"SELECT start, start + INTERVAL 1 HOUR AS \"end\", event_type, count(*) AS n FROM ({_SLIDE}) GROUP BY ALL"),
    ("session", "WITH m AS (SELECT *, CASE WHEN ts - lag(ts) OVER (PARTITION BY user_id, event_type ORDER BY ts) < INTERVAL 30 MINUTE THEN 0 ELSE 1 END AS new FROM events), i AS (SELECT *, sum(new) OVER (PARTITION BY user_id, event_type ORDER BY ts ROWS UNBOUNDED PRECEDING) AS s FROM m) SELECT min(ts) AS start, max(ts) + INTERVAL 30 MINUTE AS \"end\", event_type, user_id, count(*) AS n FROM i GROUP BY user_id, event_type, s"),
):
    QUERIES[f"st_{_kind}"] = lambda s, d, k=_kind: windowed_counts(load(s, d, "events").withColumn("ts", F.col("ts").cast("timestamp")), k)
    ORACLES[f"st_{_kind}"] = _sql
