"""Declared schemas of states, blocks, gates, edges and metrics."""

from __future__ import annotations

STATE_ROW = "idx long, re double, im double"
BLOCK_ROW = "block_id long, n_amp int, codec string, level tinyint, delta double, payload binary, raw_bytes long, cb_bytes long, digest binary, norm2 double, n_nonzero int"
GATE_ROW = "circuit_id string, step int, name string, target int, controls array<int>, params array<double>, matrix array<double>"
METRIC_ROW = "run_id string, step int, rank int, level tinyint, delta double, raw_bytes long, cb_bytes long, ratio double, t_comp double, t_decomp double, t_comm double, t_compute double, cache_lookups long, cache_hits long, blocks_touched long, blocks_skipped long"
EDGE = "u int, v int, w double"
ERROR_ROW = "block_id long, pos int, x double, x_hat double, rel_err double, norm_err double"

#: Error bounds from lossless to the loosest.
LEVELS = (0.0, 1e-5, 1e-4, 1e-3, 1e-2, 1e-1)
#: Widest register: an index is a LONG.
MAX_QUBITS = 62
