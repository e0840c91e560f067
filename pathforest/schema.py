"""Schemas shared by indexes and matchers."""

NODES = "doc_id bigint, l bigint, r bigint, d int, label string, kind string, parent_l bigint, ord int"
GROUPED = "doc_id bigint, label string, kind string, l array<bigint>, r array<bigint>, d array<int>"
MATCHES = "query_id string, doc_id bigint, nodes array<struct<l:bigint,r:bigint,d:int>>"
COUNTS = "query_id string, doc_id bigint, n bigint"
MATCHED = "query_id string, doc_id bigint"
WORK = (
    "method string, doc_id bigint, elements bigint, read bigint, skipped bigint, pushes bigint, transitions bigint, "
    "queue_moves bigint, peak_states bigint, peak_depth bigint, matches bigint"
)
