"""Column contracts of the frames that pass between the modules."""

READINGS = "grp string, node bigint, value double, tie bigint"
TOPOLOGY = "node bigint, parent bigint, depth int, host bigint, is_virtual boolean, x double, y double"
PARTS = "node bigint, component bigint, comp_root bigint, is_virtual boolean"
ENTRIES = "grp string, sample_id bigint, n_ground bigint, p double, value double, tie bigint, rhat double, u bigint"
LEDGER = "method string, phase string, src bigint, dst bigint, items bigint, bytes bigint"
ANSWERS = "grp string, phi int, target_rank bigint, value double, rank_est double"
EVERY = "all"  # the group of readings that are not grouped
