"""Column layouts of the engine's tables, as DDL strings."""

FILES = "file_id bigint, client_id string, kind string, content binary"
SIGS = "sig_id bigint, kind string, pattern string, digest string"
RUNS = "array<struct<bytes:binary,gap_min:int,gap_max:int>>"
HITS = "file_id bigint, client_id string, kind string, off bigint, h1 bigint, h2 bigint, gram binary, windows bigint, near_probes bigint, far_probes bigint"
FOUND = "file_id bigint, sig_id bigint"
