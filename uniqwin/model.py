"""Names, schemas and defaults. Positions count from 1; windows are closed on both sides."""

from __future__ import annotations

from dataclasses import dataclass

WINDOWS = "seq_id long, start long, stop long, len long"
ANSWERS = "seq_id long, pos long, start long, stop long, len long, kind string"
RUNS = "seq_id long, from_pos long, to_pos long, kind string, start long, stop long"
QUERIES = "seq_id long, pos long"
DEPTHS = "seq_id long, pos long, depth long"

#: How an answer came about: a kernel, the kernel before stretched right to the position, or the one after stretched left.
KINDS = ("kernel", "right", "left")


@dataclass(frozen=True)
class Config:
    """Defaults of the engine choice and of the distributed layout."""

    row_symbols: int = 4_000_000  # a longer sequence is one for the distributed engine
    block_symbols: int = 65_536
    cap_symbols: int = 32
    max_occ: int = 1
    ties: str = "leftmost"  # or all, any


DEFAULT = Config()
