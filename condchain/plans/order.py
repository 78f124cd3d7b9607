"""Column orders of a chain, and how to keep a predictor's input within its limits."""

from __future__ import annotations

import hashlib
import math
from dataclasses import dataclass


def _shuffled(names: list[str], seed: int, trial: int) -> list[str]:
    return sorted(names, key=lambda n: hashlib.md5(f"{n}:{seed}:{trial}".encode()).hexdigest())


def resolve(names: list[str], target: str, order: str = "in_order", seed: int = 42, trial: int = 0) -> list[str]:
    """``in_order``: as given; ``target_last``: the others permuted; ``full_random``: all permuted. Each trial has its own permutation."""
    if order == "in_order":
        return list(names)
    if order == "target_last":
        return [*_shuffled([n for n in names if n != target], seed, trial), target]
    if order == "full_random":
        return _shuffled(names, seed, trial)
    raise ValueError(f"no such order: {order}")


@dataclass(frozen=True)
class Split:
    """Disjoint random batches of even size, each synthesized by itself."""

    batches: int
    exact: bool = True


@dataclass(frozen=True)
class Coreset:
    """A smaller context in place of the real table: one row in ``ratio``."""

    ratio: int
    method: str = "kmeans"  # or uniform, stratified, medoid


def plan_scale(rows: int, columns: int, limit_rows: int = 100_000, limit_cells: int | None = None) -> Split | None:
    """None if one call can take all rows, else the fewest batches whose size is within the limits."""
    most = min(limit_rows, (limit_cells or rows * columns) // columns)
    return None if rows <= most else Split(math.ceil(rows / max(1, most)))


def input_cost(rows: int, columns: int, scale: Split | Coreset | None = None) -> dict[str, int]:
    """Cells that go into the predictor: in all, and in the largest single call. Call j has j columns, the first call two."""
    size, calls = rows, 1
    if isinstance(scale, Split):
        size, calls = math.ceil(rows / scale.batches), scale.batches
    elif isinstance(scale, Coreset):
        size = math.ceil(rows / scale.ratio)
    each = [2, *range(2, columns + 1)]
    total = rows if isinstance(scale, Split) else size
    return {"calls": calls * columns, "total": total * sum(each), "largest": size * max(each)}
