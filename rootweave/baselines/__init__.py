"""The methods that hook-and-skip is compared with; all give (vertex, component = smallest id)."""

from .contraction import decompose_contract, random_contract, recursive_sql, two_star
from .hooking import edge_once, frontier_filter, hook_jump_classic, root_edges_full_jump, segments
from .propagation import propagate, propagate_delta, propagate_jump, range_propagate, worklist
from .traversal import bfs_components, disjoint_sets, edge_once_serial, giant_then_propagate, traverse_serial

#: By the codes of the survey.
ALL = {
    "T1": lambda e, v: traverse_serial(e, v, "bfs"),
    "T2": lambda e, v: disjoint_sets(e, v, "size"),
    "T3": propagate,
    "T4": propagate_jump,
    "T5": hook_jump_classic,
    "G2": segments,
    "G3": frontier_filter,
    "G4": worklist,
    "G5": root_edges_full_jump,
    "P1": range_propagate,
    "P2": lambda e, v: edge_once(e, v, "async"),
    "P3": bfs_components,
    "P4": propagate_delta,
    "P5": giant_then_propagate,
    "P6": decompose_contract,
    "S1": lambda e, v: traverse_serial(e, v, "dfs"),
    "S2": edge_once_serial,
    "S3": lambda e, v: traverse_serial(e, v, "bfs"),
    "S4": lambda e, v: traverse_serial(e, v, "bfs", "csr"),
    "X1": two_star,
    "X2": random_contract,
    "X3": recursive_sql,
}
#: Other modes of the same codes.
MODES = {
    "T2_id": lambda e, v: disjoint_sets(e, v, "id"),
    "P2_sync": lambda e, v: edge_once(e, v, "sync"),
    "P2_blocked": lambda e, v: edge_once(e, v, "blocked"),
    "P3_pull": lambda e, v: bfs_components(e, v, "pull"),
    "P3_auto": lambda e, v: bfs_components(e, v, "auto"),
    "P6_det": lambda e, v: decompose_contract(e, v, mode="det"),
    "P6_nondet": lambda e, v: decompose_contract(e, v, mode="nondet"),
}
