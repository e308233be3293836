"""Post-processing: merge close centers. An extension, off by default."""

from __future__ import annotations

from collections.abc import Iterator

import numpy as np
import pyarrow as pa
from pyspark import StorageLevel
from pyspark.sql import DataFrame
from pyspark.sql import functions as F

from gausplit import kernels as kn
from gausplit.functions import normal as nm
from gausplit.lloyd import Centers, assign, lloyd_pass, pack
from gausplit.normality import by_cluster
from gausplit.sources.points import valid

BLOCK_POINTS, BLOCK_CENTERS = 250_000, 8_192  # of a block of centers that lie close together; a task holds two blocks at most
PAIRS, VALUES = 500_000, 1 << 20  # pairs that a task looks at, and projections that it tests, at once
SLACK = 1e-9  # rounding of distances between boxes


def _joined(root: np.ndarray, pairs: np.ndarray) -> np.ndarray:
    """``root`` (each index's smallest one in its group) with the groups of ``pairs`` (m x 2) joined."""
    root = root.copy()
    while len(pairs):
        ends = root[pairs]
        pairs = pairs[ends[:, 0] != ends[:, 1]]
        ends = np.sort(root[pairs], axis=1)
        np.minimum.at(root, ends[:, 1], ends[:, 0])
        while (root != root[root]).any():
            root = root[root]
    return root


def _union(c: Centers, pairs: np.ndarray) -> Centers:
    return _merged(c, _joined(np.arange(len(c.cids)), pairs))


def _merged(c: Centers, root: np.ndarray) -> Centers:
    n = c.n if c.n is not None else np.ones(len(c.cids), np.int64)
    order = np.argsort(root, kind="stable")
    first = np.flatnonzero(np.diff(root[order], prepend=-1))
    w = np.maximum(n[order], 1e-12)
    if not len(first):
        return Centers(c.cids, c.pos, n=n)
    pos = np.add.reduceat(c.pos[order] * w[:, None], first) / np.add.reduceat(w, first)[:, None]
    return Centers(c.cids[order[first]], pos, np.add.reduceat(n[order], first).astype(np.int64))


def close_pairs(c: Centers, tau: float) -> np.ndarray:
    """(i, j) with i < j of centers within tau (m x 2), the closest first; distances in blocks of rows. For few centers: the list can hold k^2 / 2 pairs."""
    k = len(c.cids)
    step = max(1, 4_000_000 // max(1, k * c.pos.shape[1]))
    found, gaps = [np.zeros((0, 2), np.int64)], [np.zeros(0)]
    for a in range(0, k, step):
        d = np.sqrt(((c.pos[a : a + step, None] - c.pos[None]) ** 2).sum(axis=2))
        i, j = np.nonzero(d <= tau)
        later = j > i + a
        i, j = i[later], j[later]
        found.append(np.column_stack([i + a, j]))
        gaps.append(d[i, j])
    return np.concatenate(found)[np.argsort(np.concatenate(gaps), kind="stable")]


def close_groups(pos: np.ndarray, tau: float) -> np.ndarray:
    """Smallest index that each center reaches over steps of at most tau, without a list of pairs.

    Pairs of boxes are gone through level by level: far ones are left out, those wholly within tau are joined at once, and so
    are left out pairs of boxes that are in one group already. Single centers only meet in what remains.
    """
    k = len(pos)
    root = np.arange(k)
    if k < 2:
        return root
    order = kn.box_order(pos)
    x = pos[order]
    edges, boxes = kn.boxes_of(x)
    a = b = np.zeros(1, np.int64)
    for level, (lo, hi) in enumerate(boxes[::-1]):
        if level:
            two = a != b
            a, b = np.concatenate([2 * a, 2 * a, 2 * a + 1, 2 * a[two] + 1]), np.concatenate([2 * b, 2 * b + 1, 2 * b + 1, 2 * b[two]])
        start = edges[: -1 : (len(edges) - 1) // len(lo)]
        near, far = np.zeros(len(a)), np.zeros(len(a))
        for j in range(pos.shape[1]):
            near += np.maximum(0, np.maximum(lo[a, j] - hi[b, j], lo[b, j] - hi[a, j])) ** 2
            far += np.maximum(hi[a, j] - lo[b, j], hi[b, j] - lo[a, j]) ** 2
        whole = far <= tau * tau * (1 - SLACK)
        if whole.any():
            size = np.diff(np.append(start, k))
            full = np.unique(np.concatenate([a[whole], b[whole]]))
            rows = np.repeat(start[full] - np.cumsum(size[full]) + size[full], size[full]) + np.arange(size[full].sum())
            root = _joined(root, np.concatenate([np.column_stack([rows, np.repeat(start[full], size[full])]), np.column_stack([start[a[whole]], start[b[whole]]])]))
        keep = (near <= tau * tau * (1 + SLACK)) & ~whole & _apart(root, start, a, b)
        a, b = a[keep], b[keep]
    size, start = np.diff(edges), edges[:-1]
    at = np.arange(size.max())
    step = max(1, PAIRS // len(at) ** 2)
    while len(a):
        i = start[a[:step]][:, None] + np.minimum(at, size[a[:step]][:, None] - 1)
        j = start[b[:step]][:, None] + np.minimum(at, size[b[:step]][:, None] - 1)
        p, u, v = np.nonzero(np.sqrt(((x[i][:, :, None] - x[j][:, None]) ** 2).sum(axis=3)) <= tau)
        root = _joined(root, np.column_stack([i[p, u], j[p, v]]))
        a, b = a[step:], b[step:]
        keep = _apart(root, start, a, b)
        a, b = a[keep], b[keep]
    least = np.full(k, k)
    np.minimum.at(least, root, order)
    out = np.empty(k, np.int64)
    out[order] = least[root]
    return out


def _apart(root: np.ndarray, start: np.ndarray, a: np.ndarray, b: np.ndarray) -> np.ndarray:
    """Which pairs of boxes are not in one group as a whole."""
    low, high = np.minimum.reduceat(root, start), np.maximum.reduceat(root, start)
    return (low[a] != high[a]) | (low[b] != high[b]) | (low[a] != low[b])


def _first_of_each(pairs: np.ndarray, k: int, m: int) -> np.ndarray:
    """Which pairs are among the first m of one of their two centers."""
    flat = pairs.ravel()
    order = np.argsort(flat, kind="stable")
    start = np.searchsorted(flat[order], np.arange(k))
    rank = np.empty(len(flat), np.int64)
    rank[order] = np.arange(len(flat)) - start[flat[order]]
    return (rank.reshape(-1, 2) < m).any(axis=1)


def merge_close(c: Centers, points: DataFrame | None = None, method: str = "distance", tau: float = 5.0, alpha: float = 1e-4) -> Centers:
    """``distance``: centers within tau become one. ``gaussian_pair``: two within tau do if their joint points look normal on the line between them.

    Neither makes a list of all pairs. A pair whose centers have become one over other pairs is not tested: it could change nothing.
    Nor is one whose statistic is over the limit by the empty stretch between the two clusters alone (:class:`Members`). All others are.
    """
    groups = close_groups(c.pos, tau)
    if method == "distance" or len(np.unique(groups)) == len(groups):
        return _merged(c, groups)
    return _merged(c, _normal_groups(points, c, tau, nm.critical_value(alpha)))


def _normal_groups(points: DataFrame, c: Centers, tau: float, limit: float) -> np.ndarray:
    """Smallest index that each center reaches over pairs within tau that pass the test.

    Centers are put into blocks of neighbors. First a task tests the pairs of one block, then one the pairs between two blocks that
    are not in one group yet, of neighboring blocks and then of all others. Clusters too large for a block are tested by a join at the end.
    """
    k, dims = c.pos.shape
    usable = valid(points.select(F.lit(0).cast("long").alias("id"), "features"), dims)
    rows = pack(usable).drop("ids").persist(StorageLevel.MEMORY_AND_DISK)
    try:
        n = lloyd_pass(rows, c).n
        order = kn.box_order(c.pos)
        order = order[n[order] <= BLOCK_POINTS]
        block = np.full(k, -1, np.int32)
        total = at = 0
        count = 0
        for i in order.tolist():
            if count and (total + n[i] > BLOCK_POINTS or count == BLOCK_CENTERS):
                at, total, count = at + 1, 0, 0
            block[i] = at
            total, count = total + n[i], count + 1
        blocks = [order[v] for v in np.split(np.arange(len(order)), np.flatnonzero(np.diff(block[order])) + 1)] if len(order) else []
        root = _joined(np.arange(k), _links(rows, c, blocks, block, np.arange(k), tau, limit, False))
        pairs = _close_blocks(c.pos, blocks, tau)
        first = _first_of_each(pairs, len(blocks), 3)  # most of what is one group is so after these
        for some in (pairs[first], pairs[~first]):
            root = _joined(root, _links(rows, c, _between(blocks, some, root), block, root, tau, limit, True))
        large = np.flatnonzero(n > BLOCK_POINTS)
        return _with_large(usable, c, large, root, tau, limit) if len(large) else root
    finally:
        rows.unpersist()


def _close_blocks(pos: np.ndarray, blocks: list[np.ndarray], tau: float) -> np.ndarray:
    """Pairs of blocks (m x 2) whose boxes are within tau, the closest first (of those that touch, those whose middles are)."""
    if len(blocks) < 2:
        return np.zeros((0, 2), np.int64)
    lo, hi = np.array([pos[b].min(axis=0) for b in blocks]), np.array([pos[b].max(axis=0) for b in blocks])
    found, keys = [], []
    for a in range(len(blocks) - 1):
        gap = (np.maximum(0, np.maximum(lo[a] - hi[a + 1 :], lo[a + 1 :] - hi[a])) ** 2).sum(axis=1)
        b = np.flatnonzero(gap <= tau * tau * (1 + SLACK))
        found.append(np.column_stack([np.full(len(b), a), b + a + 1]))
        keys.append(np.column_stack([gap[b], ((lo[a] + hi[a] - lo[b + a + 1] - hi[b + a + 1]) ** 2).sum(axis=1)]))
    keys = np.concatenate(keys)
    return np.concatenate(found)[np.lexsort((keys[:, 1], keys[:, 0]))]


def _between(blocks: list[np.ndarray], pairs: np.ndarray, root: np.ndarray) -> list[np.ndarray]:
    """What each task needs for the pairs between two blocks that are not in one group: of a block whose partner is in the commonest group, only what is not in it."""
    out = []
    for a, b in pairs.tolist():
        odd = _odd(root[np.concatenate([blocks[a], blocks[b]])])
        in_a, in_b = odd[: len(blocks[a])], odd[len(blocks[a]) :]
        if odd.any():
            out.append(np.concatenate([blocks[a] if in_b.any() else blocks[a][in_a], blocks[b] if in_a.any() else blocks[b][in_b]]))
    return out


def _odd(root: np.ndarray) -> np.ndarray:
    """Which are not in the commonest group: of two in different groups, one is."""
    if not len(root):
        return np.zeros(0, bool)
    _, at, size = np.unique(root, return_inverse=True, return_counts=True)
    return at != size.argmax()


def _links(rows: DataFrame, c: Centers, tasks: list[np.ndarray], block: np.ndarray, root: np.ndarray, tau: float, limit: float, across: bool) -> np.ndarray:
    """Pairs (m x 2) that join all groups which passing pairs of each task's centers join; ``across``: pairs of two blocks only."""
    if not tasks:
        return np.zeros((0, 2), np.int64)
    share = rows.sparkSession.sparkContext.broadcast
    ends = np.cumsum([0, *map(len, tasks)])
    shared = share((c.pos, np.concatenate(tasks).astype(np.int32), ends))
    dealt = rows.mapInArrow(_deal_kernel(shared), "task long, piece binary").repartition(min(2 * len(tasks), 512), "task")
    test = _link_kernel(shared, share((block, root)), tau, limit, across)
    got = dealt.groupBy("task").agg(F.collect_list("piece").alias("pieces")).mapInArrow(test, "i long, j long").toArrow()
    return np.column_stack([got.column(v).to_numpy() for v in ("i", "j")]).astype(np.int64).reshape(-1, 2)


def _deal_kernel(shared):
    """Packed rows to (task, piece): the points of a task's centers, as bytes of their number, their centers' indices and their values."""

    def run(stream: Iterator[pa.RecordBatch]) -> Iterator[pa.RecordBatch]:
        pos, members, ends = shared.value
        order = np.argsort(members, kind="stable")
        tasks = np.repeat(np.arange(len(ends) - 1), np.diff(ends))[order]
        count = np.bincount(members, minlength=len(pos))
        start = np.cumsum(count) - count
        for x, _, _, search in kn.points_of(stream, pos.shape[1]):
            i, _ = search(x, pos, count > 0)
            times = count[i]
            at = np.repeat(np.arange(len(i)), times)
            task = tasks[np.arange(len(at)) + np.repeat(start[i] - np.cumsum(times) + times, times)]
            by = np.argsort(task, kind="stable")
            at, task = at[by], task[by]
            edge = np.flatnonzero(np.diff(task, prepend=-1, append=-1)) if len(task) else np.zeros(1, np.int64)
            pieces = [np.concatenate([[b - a], i[at[a:b]], x[at[a:b]].ravel()]).astype(float).tobytes() for a, b in zip(edge[:-1], edge[1:], strict=True)]
            yield pa.RecordBatch.from_arrays([pa.array(task[edge[:-1]], pa.int64()), pa.array(pieces, pa.binary())], names=["task", "piece"])

    return run


def _link_kernel(shared, groups, tau: float, limit: float, across: bool):
    """Rows (task, pieces) to links (i, j)."""

    def run(stream: Iterator[pa.RecordBatch]) -> Iterator[pa.RecordBatch]:
        pos, members, ends = shared.value
        block, root = groups.value
        for batch in stream:
            for task, pieces in zip(batch.column("task").to_pylist(), batch.column("pieces"), strict=True):
                who, xs = [], []
                for piece in pieces:
                    v = np.frombuffer(piece.as_buffer(), float)
                    m = int(v[0])
                    who.append(v[1 : m + 1].astype(np.int64))
                    xs.append(v[m + 1 :].reshape(m, -1))
                ids = np.sort(members[ends[task] : ends[task + 1]]).astype(np.int64)
                held = Members(pos[ids], np.searchsorted(ids, np.concatenate(who)), np.concatenate(xs), limit)
                got = ids[held.links(root[ids], block[ids] if across else None, tau)]
                yield pa.RecordBatch.from_arrays([pa.array(got[:, 0]), pa.array(got[:, 1])], names=["i", "j"])

    return run


#: ln Phi, ln(1 - Phi) and Phi at multiples of 1 / FINE up to END on both sides.
FINE, END = 64, 38


class Members:
    """Centers with their points, and the tests of their pairs.

    ``over`` tells from counts, means, spreads and radii alone that a pair fails. No point lies in the stretch between the two balls that hold
    the clusters, so the share of points below it is the same all along, and the statistic (an integral of what is never negative) is at least its part over
    that stretch, which has a closed form. Its ends are moved inwards to the next entry of a table.
    """

    def __init__(self, pos: np.ndarray, at: np.ndarray, x: np.ndarray, limit: float):
        k, dims = pos.shape
        order = np.argsort(at, kind="stable")
        at, self.x = at[order], x[order]
        self.pos, self.limit = pos, limit
        self.n = np.bincount(at, minlength=k)
        self.start = np.cumsum(self.n) - self.n
        held = np.maximum(self.n, 1)
        self.mean = np.where(self.n[:, None] > 0, np.column_stack([np.bincount(at, self.x[:, j] - pos[at, j], k) for j in range(dims)]) / held[:, None] + pos, pos)
        y = self.x - self.mean[at]
        self.spread = {(a, b): np.bincount(at, y[:, a] * y[:, b], k) for a in range(dims) for b in range(a, dims)}
        self.radius = np.zeros(k)
        np.maximum.at(self.radius, at, np.sqrt((y * y).sum(axis=1)))
        z = np.arange(-END * FINE, END * FINE + 1) / FINE
        self.low, self.up = nm.log_tails(z)
        self.share = np.exp(self.low)

    def over(self, i: np.ndarray, j: np.ndarray) -> np.ndarray:
        """Which pairs are sure to fail; so are those without a line or with fewer than two points."""
        u = self.pos[i] - self.pos[j]
        size = np.sqrt((u * u).sum(axis=1))
        n = self.n[i] + self.n[j]
        void = (size == 0) | (n < 2)
        u = u / np.where(void, 1.0, size)[:, None]
        far = ((self.mean[i] - self.mean[j]) * u).sum(axis=1)  # the first one's mean, measured from the second's
        inner = sum((2 if a != b else 1) * u[:, a] * u[:, b] * (s[i] + s[j]) for (a, b), s in self.spread.items())
        m = np.maximum(n, 2)
        below = self.n[j] / m
        dev = np.sqrt(np.maximum((inner + self.n[i] * below * far * far) / (m - 1), 0))
        mid = self.n[i] / m * far
        scale = FINE / np.where(dev > 0, dev, 1.0)
        a = np.ceil(np.clip((self.radius[j] - mid) * scale, -END * FINE, END * FINE) + 1e-4).astype(np.int64) + END * FINE
        b = np.floor(np.clip((far - self.radius[i] - mid) * scale, -END * FINE, END * FINE) - 1e-4).astype(np.int64) + END * FINE
        open_ = (b > a) & (dev > 0)
        a, b = np.where(open_, a, 0), np.where(open_, b, 0)
        part = below**2 * (self.low[b] - self.low[a]) - (1 - below) ** 2 * (self.up[b] - self.up[a]) - (self.share[b] - self.share[a])
        sure = open_ & (n > 3) & (nm.corrected(m * part, m) > self.limit * (1 + 1e-6) + 1e-6)  # the correction is positive from 4 on
        return void | sure

    def passing(self, pairs: np.ndarray) -> np.ndarray:
        """Which of ``pairs`` pass the test."""
        out = np.zeros(len(pairs), bool)
        size = self.n[pairs].sum(axis=1)
        ends = np.cumsum(size)
        a = 0
        while a < len(pairs):
            b = max(a + 1, int(np.searchsorted(ends, ends[a] - size[a] + VALUES, side="right")))
            p = pairs[a:b]
            each = self.n[p].ravel()
            rows = np.arange(each.sum()) + np.repeat(self.start[p].ravel() - np.cumsum(each) + each, each)
            n = size[a:b]
            at = np.repeat(np.arange(len(p)), n)
            d = self.pos[p[:, 0]] - self.pos[p[:, 1]]
            t = np.zeros(len(rows))
            for j in range(self.x.shape[1]):
                t += self.x[rows, j] * d[at, j]
            out[a:b] = nm.anderson_darling_of_groups(t, at, n) <= self.limit
            a = b
        return out

    def links(self, root: np.ndarray, block: np.ndarray | None, tau: float) -> np.ndarray:
        """Pairs that join the groups which passing pairs within tau join (``block``: pairs of two blocks only), beyond those of ``root``.

        First the two closest of each center are tested, then all, the closest first, twice as many of each center from turn to turn.
        """
        k = len(root)
        root = np.unique(root, return_index=True, return_inverse=True)
        root = root[1][root[2]]
        turn = np.arange(k)
        if block is not None and k:  # those that lie closest to the other block join most
            gap = np.zeros(k)
            for v in np.unique(block):
                here, other = block == v, self.pos[block != v]
                if len(other):
                    u = np.maximum(0, np.maximum(other.min(axis=0) - self.pos[here], self.pos[here] - other.max(axis=0)))
                    gap[here] = (u * u).sum(axis=1)
            turn = np.argsort(gap, kind="stable")
        found = [np.zeros((0, 2), np.int64)]
        for few in (True, False):
            done = np.zeros(k, bool)
            while True:  # a pair in two groups has a center that is not in the commonest one
                odd = _odd(root) & ~done
                i = turn[odd[turn]][: max(1, PAIRS // max(1, k))]
                if not len(i):
                    break
                place = np.full(k, len(i))
                place[i] = np.arange(len(i))
                d = np.zeros((len(i), k))
                for j in range(self.pos.shape[1]):
                    u = self.pos[i, j][:, None] - self.pos[:, j]
                    d += u * u
                d = np.sqrt(d)
                mask = (d <= tau) & (root[i][:, None] != root) & ~done & (place > np.arange(len(i))[:, None])
                done[i] = True
                if block is not None:
                    mask &= block[i][:, None] != block
                r, j = np.nonzero(mask)
                d, pairs = d[r, j], np.column_stack([i[r], j])
                keep = ~self.over(pairs[:, 0], pairs[:, 1])
                pairs = pairs[keep][np.argsort(d[keep], kind="stable")]
                m = 2
                while len(pairs):
                    now = _first_of_each(pairs, k, m)
                    passed = pairs[now][self.passing(pairs[now])]
                    joins = passed[root[passed[:, 0]] != root[passed[:, 1]]]
                    found.append(joins)
                    root = _joined(root, joins)
                    pairs = pairs[:0] if few else pairs[~now]
                    pairs = pairs[root[pairs[:, 0]] != root[pairs[:, 1]]]
                    m *= 2
        return np.concatenate(found)


def _with_large(points: DataFrame, c: Centers, large: np.ndarray, root: np.ndarray, tau: float, limit: float) -> np.ndarray:
    """``root`` with the pairs of centers that hold too many points for a block, tested by a join and a sort that spills."""
    found, gaps = [np.zeros((0, 2), np.int64)], [np.zeros(0)]
    seen = np.zeros(len(root), bool)
    for i in large.tolist():
        seen[i] = True
        d = np.sqrt(((c.pos[i] - c.pos) ** 2).sum(axis=1))
        j = np.flatnonzero((d <= tau) & ~seen & (root != root[i]))
        found.append(np.column_stack([np.full(len(j), i), j]))
        gaps.append(d[j])
    pairs, m = np.concatenate(found)[np.argsort(np.concatenate(gaps), kind="stable")], 2
    if not len(pairs):
        return root
    near = assign(points.select("id", "features"), c).select("features", "cid").where("cid IS NOT NULL").persist(StorageLevel.MEMORY_AND_DISK)
    try:
        while len(pairs):
            now = _first_of_each(pairs, len(c.cids), m)
            root = _joined(root, _normal_pairs(near, c, pairs[now], limit))
            pairs = pairs[~now]
            pairs = pairs[root[pairs[:, 0]] != root[pairs[:, 1]]]
            m *= 2
    finally:
        near.unpersist()
    return root


def _normal_pairs(near: DataFrame, c: Centers, pairs: np.ndarray, limit: float) -> np.ndarray:
    """Those of ``pairs`` whose joint points (``near``: features, cid) pass the test."""
    rows = []
    for p, (i, j) in enumerate(pairs.tolist()):
        d = (c.pos[i] - c.pos[j]).tolist()
        rows += [(int(c.cids[i]), p, d), (int(c.cids[j]), p, d)]
    table = F.broadcast(near.sparkSession.createDataFrame(rows, "cid long, parent_cid long, dir array<double>"))
    t = F.aggregate(F.zip_with("features", "dir", lambda a, b: a * b), F.lit(0.0), lambda x, y: x + y)
    proj = near.join(table, "cid").select("parent_cid", t.alias("t"))
    ok = [r["parent_cid"] for r in by_cluster(proj).collect() if r["a2_star"] is not None and r["a2_star"] <= limit]
    return pairs[np.array(ok, np.int64)]
