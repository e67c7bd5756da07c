"""Sample sizes and the block-transfer model: arithmetic without data."""

from __future__ import annotations

import math


def sample_size(n: int, eps: float, formula: str = "practical", *, kappa: float = 0.01, rho: float = 1.0, k: int | None = None) -> int:
    """Samples a cell needs. practical: kappa * log2(n) / eps^2; theory: rho / (eps/8)^2 * (ln(8/eps) + ln n);
    multiple: k * log2(n)."""
    if n < 1 or not 0 < eps < 1:
        raise ValueError("n >= 1 and 0 < eps < 1")
    bits = math.log2(max(n, 2))
    if formula == "practical":
        size = kappa * bits / eps**2
    elif formula == "theory":
        size = rho / (eps / 8) ** 2 * (math.log(8 / eps) + math.log(n))
    elif formula == "multiple" and k:
        size = k * bits
    else:
        raise ValueError(formula)
    return max(1, math.ceil(round(size, 9)))


def sort_blocks(n: int, block: int, memory: int) -> float:
    """Block transfers of an external sort."""
    blocks = n / block
    fan = max(2.0, memory / block)
    return blocks * max(1.0, math.log(max(blocks, 2.0), fan))


def io_model(method: str, n: int, block: int = 128, memory: int | None = None, cells: int = 1, s: int = 1) -> float:
    """Block transfers of a method over n points, ``block`` points a block and ``memory`` points of memory
    (default: a tenth of the points)."""
    memory = memory or max(2 * block, n // 10)
    scan = n / block
    grid = {
        "sort": sort_blocks(n, block, memory) + scan,
        "distribute": 2 * scan + scan,  # read, write by cell, read again
        "resident": scan,
    }
    costs = {
        "scan": scan,
        "exact_disk": sort_blocks(n, block, memory),
        "tree_on_disk": n * math.log(max(n, 2), max(block, 2)),
        "global_sample": scan + sort_blocks(max(s, 1), block, memory),
        **{f"grid_{k}": v for k, v in grid.items()},
        **{f"shifted_{k}": 4 * v + scan for k, v in grid.items()},
        "shifted_one_scan": scan + scan,  # ours: the four grids share the scan; one more for the finalists
    }
    if method not in costs:
        raise ValueError(f"{method}: one of {', '.join(costs)}")
    return costs[method]


def choose_grouping(cells: int, s: int, n: int, block: int = 128, memory: int | None = None) -> str:
    """How points are grouped by cells: samples kept in memory if all of them fit, linear distribution if each
    cell can have a block of memory, else sorting."""
    memory = memory or max(2 * block, n // 10)
    if cells * s <= memory:
        return "resident"
    return "distribute" if cells <= memory // block - 1 else "sort"
