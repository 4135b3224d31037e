"""Plan choices from a few aggregates: which side carries the slots, and which layout the rounds use."""

from __future__ import annotations

from pyspark.sql import functions as F

from bicores.operators.graph import Bipartite, side_degrees


def squared_degrees(g: Bipartite) -> tuple[int, int]:
    """Sums of squared degrees of U and of V: the slot-edge rows if that side carries the slots."""
    return tuple(int(side_degrees(g, s).agg(F.coalesce(F.sum(F.col("d").cast("long") * F.col("d")), F.lit(0))).first()[0]) for s in ("u", "v"))


def cheaper_side(g: Bipartite) -> str:
    u, v = squared_degrees(g)
    return "V" if v < u else "U"


def choose_layout(slot_rows: int, task_edges: int, largest_slot: int) -> str:
    """'local' if every slot fits a task, else 'hist'; 'long' only pays for tiny tables."""
    if largest_slot <= task_edges:
        return "local"
    return "long" if slot_rows < 100_000 else "hist"
