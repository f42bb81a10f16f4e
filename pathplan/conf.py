"""Limits of the engine.  Each raises LimitExceeded by name; none shortens a result."""

from __future__ import annotations

from dataclasses import dataclass


class LimitExceeded(RuntimeError):
    """A guard of EngineConf was reached."""


@dataclass(frozen=True)
class EngineConf:
    max_rounds: int = 100_000
    #: Intervals or nodes of at most this many rows are broadcast; more are joined by shuffles.
    broadcast_rows: int = 50_000
    #: Comparisons of a nested loop of broadcast intervals, in all.
    loop_pairs: int = 20_000_000_000
    #: Rows of all sources together that a window by source may have, and comparisons that a join by source may make, since
    #: one source may have them all.
    task_rows: int = 1_000_000
    task_pairs: int = 400_000_000
    #: Edges of one weak component that one task may number depth-first.
    dfs_max_edges: int = 5_000_000
    #: Edges of a graph whose components one task finds in arrays (more: by rounds of joins), and edges between strong components
    #: that one task numbers depth-first in arrays (more: level by level).
    condense_edges: int = 20_000_000
    condensed_max_edges: int = 10_000_000
    #: Edges of a graph up to which the tasks that number it depth-first get data frames, not arrays.
    plain_edges: int = 500_000
    #: Bytes of an index or edge list that may be broadcast to in-memory kernels.
    kernel_max_bytes: int = 512 << 20
    #: Rows of an index or edge list that a plan collects for kernels in all tasks; one of more goes to a task outside the driver.
    kernel_rows: int = 200_000
    #: Bytes of an index that one task outside the driver may hold.
    apart_max_bytes: int = 800 << 20
    #: Edges of a graph that a plan collects or indexes as a whole; of a larger one it takes the part on paths between both ends.
    whole_edges: int = 1_000_000
    closure_max_rows: int = 500_000_000
    two_hop_max_edges: int = 2_000_000
    simple_max_paths: int = 10_000_000
    #: Targets up to which one pair after the other is searched; see bench.py for how it was set.
    pair_threshold: int = 3

    def check(self, name: str, value: int) -> None:
        if value > getattr(self, name):
            raise LimitExceeded(f"{name}: {value} is more than {getattr(self, name)}")


DEFAULT = EngineConf()
