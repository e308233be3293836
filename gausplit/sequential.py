"""The one-machine form in NumPy: one cluster at a time, members bound to their cluster. Oracle, and path for small groups."""

from __future__ import annotations

import numpy as np
import pandas as pd
from pyspark.sql import DataFrame

from gausplit import kernels as kn
from gausplit.functions.normal import anderson_darling, critical_value


def sequential_split(x: np.ndarray, ids: np.ndarray | None = None, alpha: float = 1e-4, passes: int = 3, min_samples: int = 20, max_k: int | None = None, seed: int = 0) -> np.ndarray:
    """Centers found by splitting clusters depth first."""
    ids = np.arange(len(x)) if ids is None else ids
    limit = critical_value(alpha)
    todo, found = [np.arange(len(x))], []
    while todo:
        rows = todo.pop()
        p = x[rows]
        mean = p.mean(axis=0)
        stop = len(rows) < min_samples or (max_k is not None and len(found) + len(todo) + 2 > max_k)
        order = np.argsort(kn.hash_ids(ids[rows], seed), kind="stable")
        other = order[(p[order] != p[order[0]]).any(axis=1)] if len(order) else order
        if stop or not len(other):
            found.append(mean)
            continue
        c = np.array([p[order[0]], p[other[0]]])
        for _ in range(passes):
            i, _ = kn.nearest(p, c)
            c = np.array([p[i == k].mean(axis=0) if (i == k).any() else c[k] for k in (0, 1)])
        i, _ = kn.nearest(p, c)
        a = anderson_darling(p @ (c[0] - c[1]))
        if np.isnan(a) or a <= limit or not (0 < i.sum() < len(i)):
            found.append(mean)
        else:
            todo += [rows[i == 1], rows[i == 0]]
    return np.array(found)


def split_groups(points: DataFrame, group: str, **o) -> DataFrame:
    """A model for each of many small groups: (group, cid, n, pos). A group is one task's data by design."""
    kind = points.schema[group].dataType.simpleString()

    def one(key: tuple, pdf: pd.DataFrame) -> pd.DataFrame:
        pdf = pdf.sort_values("id")
        x = np.array(pdf["features"].tolist(), float)
        c = sequential_split(x, pdf["id"].to_numpy(), **o)
        i, _ = kn.nearest(x, c)
        return pd.DataFrame({group: [key[0]] * len(c), "cid": np.arange(1, len(c) + 1), "n": np.bincount(i, minlength=len(c)), "pos": c.tolist()})

    return points.select(group, "id", "features").groupBy(group).applyInPandas(one, f"{group} {kind}, cid long, n long, pos array<double>")
