"""Uses of size estimates: join order, and broadcast or repartition."""

from __future__ import annotations

from itertools import permutations

from pyspark.sql import DataFrame
from pyspark.sql import functions as F


def join_order(start: str, sizes: dict[frozenset[str], float]) -> tuple[list[str], float]:
    """Left-deep order from `start` of least total intermediate size; sizes maps sets of tables to estimated rows."""
    others = sorted(set().union(*sizes) - {start})
    best = None
    for order in permutations(others):
        steps = [frozenset([start, *order[: i + 1]]) for i in range(len(order))]
        cost = sum(sizes[s] for s in steps[:-1]) if all(s in sizes for s in steps[:-1]) else float("inf")
        if best is None or cost < best[1]:
            best = ([start, *order], cost)
    return best


def distribution(rows: float, row_bytes: int, limit_bytes: int = 10 << 20) -> str:
    """'broadcast' if the estimated side fits the limit, else 'repartition'."""
    return "broadcast" if rows * row_bytes <= limit_bytes else "repartition"


def advised_join(left: DataFrame, right: DataFrame, on: str, right_rows: float, row_bytes: int, limit_bytes: int = 10 << 20) -> DataFrame:
    """The join with the advised hint on its right side."""
    if distribution(right_rows, row_bytes, limit_bytes) == "broadcast":
        return left.join(F.broadcast(right), on)
    return left.hint("shuffle_hash").join(right, on)
