"""Which search to run: a driver-side decision that can be read."""

from __future__ import annotations

from dataclasses import dataclass


@dataclass(frozen=True)
class Decision:
    method: str
    why: str


def choose(nodes: int, edges: int, rho: float, largest_block: int, m: int, max_replication: float = 3.0, max_block_rows: int = 2_000_000, local_rows: int = 200_000) -> Decision:
    """overlap-kernel, overlap-relational, growth or exact, from measured sizes.

    Overlap pays while blocks stay smaller than the graph; blocks too large for a Python worker are
    searched by joins; saturated halos fall back to growth, small graphs to the central search.
    """
    if nodes + edges <= local_rows:
        return Decision("exact", f"{nodes + edges} rows fit one worker")
    if rho > max_replication:
        return Decision("growth", f"{rho:.2f} copies of each node exceed {max_replication}")
    if largest_block > max_block_rows or m > 8:
        return Decision("overlap-relational", f"a block of {largest_block} rows or {m} keywords is too much for one worker")
    return Decision("overlap-kernel", f"{rho:.2f} copies of each node, largest block {largest_block} rows")
