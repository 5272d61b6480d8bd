"""Fixed schemas of the engine's artefacts."""

INCIDENCE = "node BIGINT, feature BIGINT, tf INT"
NODES = "node BIGINT, natural_id STRING, sort_key STRING, deg BIGINT"
FEATURES = "feature BIGINT, label STRING, df BIGINT"
FORWARD = "node BIGINT, feats ARRAY<BIGINT>"
INVERTED = "feature BIGINT, df BIGINT, list ARRAY<STRUCT<pos: BIGINT, tf: INT>>"
ORDERING = "node BIGINT, pos BIGINT"
SECTIONS = "node BIGINT, pos BIGINT, level INT, lo BIGINT, n BIGINT"
TELEMETRY = "run STRING, level INT, lo BIGINT, n BIGINT, pass INT, moved BIGINT, started DOUBLE, ended DOUBLE"
EVENTS = "event_id BIGINT, ts TIMESTAMP_NTZ, user_id BIGINT, event_type STRING, value DOUBLE, props STRING"
