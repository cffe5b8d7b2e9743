"""Which engine a graph of some size takes, and what it holds and moves; all figures follow from a few bounds."""

from __future__ import annotations

from dataclasses import dataclass

from grammargraph.operators.pieces import KERNEL_BYTES, TASK_BYTES

#: Bytes of one broadcast rule: two sides, twice while it is looked up.
RULE_BYTES = 32
GLOBAL_EDGES = 100_000_000


@dataclass(frozen=True)
class Plan:
    """strategy: one grammar over all rows, or pieces (with rules learnt on a sample first)."""

    strategy: str
    piece_edges: int
    pieces: int
    max_rules: int
    offsets_bytes: int
    shuffle_bytes: int


def plan(edges: int, task_bytes: int = TASK_BYTES, broadcast_bytes: int = 256 << 20) -> Plan:
    """The run for a graph of `edges` edges on tasks with task_bytes of memory, broadcasting at most broadcast_bytes."""
    most = broadcast_bytes // RULE_BYTES
    piece = max(1, min(edges, task_bytes // KERNEL_BYTES))
    count = -(-edges // piece)
    if edges <= GLOBAL_EDGES:
        return Plan("global", piece, count, most, 16 * count, 16 * edges)
    return Plan("pieces after shared rules", piece, count, most, 16 * count, 16 * edges)
