"""The engine's row types."""

LONG = "series_id string, pos bigint, x double"
BLOCK = "series_id string, block_id bigint, first_pos bigint, n_own int, vals array<double>"
QUERY = "query_id string, q array<double>"
CANDIDATE = "query_id string, series_id string, block_id bigint, start bigint, lb double, contrib array<double>"
MATCH = "query_id string, series_id string, start bigint, length int, distance double, rank int"
STATS = "method string, query_id string, series_id string, portion bigint, stage string, windows bigint"
#: What scan kernels emit: matches (stage is null) and stage counts (start is null) in one stream.
RAW = "query_id string, series_id string, portion bigint, start bigint, distance double, stage string, windows bigint"
