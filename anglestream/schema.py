"""Schemas of the tables that the engine passes around (fixed, never inferred)."""

ENTRY = "window_id long, vec_id long, dim_id string, x double"
DELTA = "window_id long, kind string, op string, vec_id long, dim_id string, old_x double, new_x double"
ASSIGNMENT = "window_id long, vec_id long, cluster_id long, via string, angle double"
#: comparisons of vectors with references, members and anchors (two for each place in the tables), and what the searches did
COUNTERS = ("ref_comparisons", "member_comparisons", "anchor_comparisons", "cells_visited", "cells_skipped", "hits", "fallbacks", "new_clusters", "refs")
EVENT = "event_id long, ts timestamp_ntz, user_id long, event_type string, value double, props string"
