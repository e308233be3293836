"""What a run costs: a ledger of what happened, and closed-form models."""

from __future__ import annotations

import math
from dataclasses import dataclass, field

from pyspark.sql import Column
from pyspark.sql import functions as F


@dataclass
class Ledger:
    """Reads, distances, shuffled records, tests and jobs, counted from results (a retried task counts once).

    ``shuffled`` counts rows that cross the network: partial rows of tasks where sums are merged, projections where
    those are dealt. Reads for setting up (checks, seeds) and for reports are steps of their own.
    """

    rows: list[dict] = field(default_factory=list)
    round: int = 0

    def scan(self, step: str, n: int, centers: int, shuffled: int = 0, tests: int = 0, reads: int = 1) -> None:
        self.rows.append({"round": self.round, "step": step, "reads": reads, "distances": n * centers, "shuffled": shuffled, "tests": tests, "centers": centers})

    def total(self, what: str, *steps: str) -> int:
        """Sum over ``steps`` (none named: the rounds' own, without setting up)."""
        return sum(r[what] for r in self.rows if (r["step"] in steps if steps else r["step"] not in ("check", "seed", "report")))

    def jobs_per_round(self) -> dict[int, int]:
        out: dict[int, int] = {}
        for r in self.rows:
            if r["round"]:
                out[r["round"]] = out.get(r["round"], 0) + 1
        return out


def rounds_model(k: int) -> dict[str, float]:
    return {"log2": math.log2(k), "ceil_log2": math.ceil(math.log2(k)), "one_plus_log2": 1 + math.log2(k)}


def cost_model(method: str, n: int, k: int, passes: int = 10, accounting: str = "paper") -> dict[str, float]:
    """Reads, distances, tests and worst-case shuffled coordinates of a whole run (one pass for ``sweep_pass``)."""
    if method == "split":
        r = math.ceil(math.log2(k)) if k > 1 else 1
        per = 8 if accounting == "paper" else 14
        return {"rounds": r, "reads": 4 * r, "distances": per * n * k, "tests": 2 * k, "shuffled": 4 * n * r}
    if method == "sweep_pass":
        d = n * k * k if accounting == "paper" else n * k * (k + 1) // 2
        return {"rounds": 1, "reads": 1, "distances": d, "tests": 0, "shuffled": n * k}
    if method == "sweep":
        one = cost_model("sweep_pass", n, k, accounting=accounting)
        return {"rounds": passes, "reads": passes + 1, "distances": passes * one["distances"], "tests": 0, "shuffled": passes * n * k}
    if method == "classic":
        return {"rounds": passes * k, "reads": passes * k, "distances": passes * n * k * (k + 1) // 2, "tests": 0, "shuffled": passes * n * k}
    raise ValueError(method)


def cost_columns(method: str, n: Column, k: Column) -> dict[str, Column]:
    """:func:`cost_model` in the published accounting for columns of n and k (1 at least): ``split`` and ``sweep_pass``."""
    if method == "split":
        r = F.length(F.bin(k - 1)).cast("long")  # bits of k - 1: log2, rounded up, without rounding errors
        return {"rounds": r, "reads": 4 * r, "distances": 8 * n * k, "tests": 2 * k, "shuffled": 4 * n * r}
    if method == "sweep_pass":
        one = F.lit(1).cast("long")
        return {"rounds": one, "reads": one, "distances": n * k * k, "tests": F.lit(0).cast("long"), "shuffled": n * k}
    raise ValueError(method)


def memory_model(size: float, dims: int, k: int, split: float = 64 * 2**20, bytes_per_value: int = 15) -> dict[str, float]:
    """(numbers or Columns) Bytes of projections (8 each) of: all points, a cluster of equal size, one input split; and the number of points."""
    points = size / (bytes_per_value * dims)
    return {"points": points, "one_cluster": 8 * points, "equal_clusters": 8 * points / k, "split": 8 * split / (bytes_per_value * dims)}


def power_exponents(xs: list[float], ys: list[float]) -> list[float]:
    """Exponents of growth between neighbours."""
    return [math.log(b / a) / math.log(q / p) for p, q, a, b in zip(xs, xs[1:], ys, ys[1:], strict=False)]


def line_fit(xs: list[float], ys: list[float]) -> tuple[float, float, float]:
    """Intercept, slope and R^2 of a least-squares line."""
    n, mx, my = len(xs), sum(xs) / len(xs), sum(ys) / len(ys)
    sxx = sum((x - mx) ** 2 for x in xs)
    slope = sum((x - mx) * (y - my) for x, y in zip(xs, ys, strict=True)) / sxx
    res = sum((y - my - slope * (x - mx)) ** 2 for x, y in zip(xs, ys, strict=True))
    tot = sum((y - my) ** 2 for y in ys)
    assert n
    return my - slope * mx, slope, 1 - res / tot if tot else 1.0
