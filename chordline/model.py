"""Schemas of the engine's tables."""

from __future__ import annotations

READING = "series_id string, pos long, x double"
SERIES = "series_id string, n long, values array<long>"
LAYOUT = "part_id int, slot int, series_id string, n long"
SEGMENT = "part_id int, slot int, seg_no int, vals array<long>"
CHUNK = "series_id string, chunk_no int, vals array<long>"
LOCAL_INDEX = "series_id string, part_id int, slot int, chunk_no int, table_id int, bucket long"
QUERY = "query_id string, q array<long>, k int"
QUERY_KEYS = "query_id string, offset int, table_id int, bucket long"
KNN = "query_id string, series_id string, start long, dist2 long"
