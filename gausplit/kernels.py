"""Arrow kernels over point partitions: nearest center, partial sums, projections. Bad rows never enter one.

Each kernel reads (id, features) batches, keeps state of O(centers x dims) per task and emits one row per
center (or one per point where that is the result). Nothing here shuffles.
"""

from __future__ import annotations

from collections.abc import Iterator

import numpy as np
import pyarrow as pa

BLOCK = 4096
CHUNK, LEAF, FEW = 65_536, 64, 8  # points of a packed row, and of the smallest box in it; centers that need no boxes
MANY, GROUP, LAST = 2_048, 8, 16  # centers that meet boxes in groups first, centers of a group, and groups a box at which single centers take over
TOGETHER = 1 << 25  # bytes of values that are ordered at once


def matrix(batch: pa.RecordBatch, dims: int | None = None, column: str = "features") -> tuple[np.ndarray, np.ndarray | None]:
    """Feature arrays of a batch as rows x dims, and which rows those are (None: all).

    Rows whose array is null, of another length, or holds a null, NaN or infinity are left out, as are rows of a null id.
    ``dims=None`` takes the length of the first array.
    """
    a = batch.column(column)
    if not len(a):
        return np.zeros((0, dims or 0)), None
    size = np.asarray(a.value_lengths().fill_null(-1))
    if dims is None:
        dims = int(size[size >= 0][0]) if (size >= 0).any() else 0
    ok = size == dims
    if "id" in batch.schema.names and batch.column("id").null_count:
        ok &= np.asarray(batch.column("id").is_valid())
    if not ok.all():
        a = a.filter(pa.array(ok))
    flat = a.flatten().to_numpy(zero_copy_only=False).astype(float, copy=False)
    x = flat.reshape(len(a), dims)
    fine = np.isfinite(x).all(axis=1)
    if not fine.all():
        ok[ok] = fine
        x = x[fine]
    return x, None if ok.all() else np.flatnonzero(ok)


def taken(batch: pa.RecordBatch, column: str, rows: np.ndarray | None) -> np.ndarray:
    """A column's values at ``rows`` of :func:`matrix`."""
    c = batch.column(column)
    return (c if rows is None else c.take(pa.array(rows))).to_numpy(zero_copy_only=False)


def nearest(x: np.ndarray, c: np.ndarray, wanted: np.ndarray | None = None) -> tuple[np.ndarray, np.ndarray]:
    """Index of the nearest row of ``c`` (first at ties) and squared distance, in blocks.

    Candidates come from the expanded form; those within rounding of the best are compared by direct differences.
    ``wanted`` is for :func:`nearest_in_boxes`; here every answer is exact.
    """
    out, best = np.empty(len(x), np.int64), np.empty(len(x))
    cc = (c * c).sum(axis=1)
    for a in range(0, len(x), BLOCK):
        p = x[a : a + BLOCK]
        d = cc - 2 * p @ c.T
        i = d.argmin(axis=1)
        rows = np.arange(len(p))
        slack = 1e-9 * (np.abs(d[rows, i]) + (p * p).sum(axis=1) + 1e-300)
        close = d <= (d[rows, i] + slack)[:, None]
        for r in np.flatnonzero(close.sum(axis=1) > 1):
            k = np.flatnonzero(close[r])
            i[r] = k[((p[r] - c[k]) ** 2).sum(axis=1).argmin()]
        out[a : a + BLOCK] = i
        best[a : a + BLOCK] = ((p - c[i]) ** 2).sum(axis=1)
    return out, best


def box_order(x: np.ndarray) -> np.ndarray:
    """An order in which each half, quarter, ... of the rows (down to LEAF) lies on one side of a cut: what :func:`nearest_in_boxes` expects."""
    order = np.arange(len(x))
    stack = [(0, len(x))]
    while stack:
        a, b = stack.pop()
        if b - a <= LEAF:
            continue
        part = order[a:b]
        p = x[part]
        m = (b - a) // 2
        order[a:b] = part[np.argpartition(p[:, int(np.ptp(p, axis=0).argmax())], m)]
        stack += [(a, a + m), (a + m, b)]
    return order


def boxes_of(x: np.ndarray) -> tuple[np.ndarray, list]:
    """Edges of the smallest boxes of rows in :func:`box_order`, and the corners of the boxes of each level, the smallest first."""
    edges = np.array([0, len(x)])
    while (size := np.diff(edges)).max() > LEAF:
        both = np.empty(2 * len(size) + 1, np.int64)
        both[::2], both[1::2] = edges, edges[:-1] + size // 2
        edges = both
    boxes = [(np.minimum.reduceat(x, edges[:-1]), np.maximum.reduceat(x, edges[:-1]))]
    while len(boxes[-1][0]) > 1:
        lo, hi = boxes[-1]
        boxes.append((np.minimum(lo[::2], lo[1::2]), np.maximum(hi[::2], hi[1::2])))
    return edges, boxes


_grouped: tuple = (None, None)  # the last centers that were put into groups, and how


def groups_of(c: np.ndarray, wanted: np.ndarray | None) -> tuple:
    """Centers in groups of GROUP that lie close together: an order, then for each group its box, one of its centers, and whether it has a wanted one.

    Few centers are groups of their own. The groups of the last ``c`` are kept: a task asks for all of its rows.
    """
    global _grouped
    if len(c) <= MANY:
        return np.arange(len(c)), c, c, c, wanted
    last = _grouped
    if last[0] is not c:
        wide = np.argsort(-np.ptp(c, axis=0), kind="stable")
        strips = int(np.ceil(np.sqrt(len(c) / GROUP)))
        strip = np.empty(len(c), np.int64)
        strip[np.argsort(c[:, wide[0]], kind="stable")] = np.arange(len(c)) * strips // len(c)
        order = np.lexsort((c[:, wide[-1 if len(wide) < 2 else 1]], strip))
        start = np.arange(0, len(c), GROUP)
        at = c[order]
        last = _grouped = (c, (order, np.minimum.reduceat(at, start), np.maximum.reduceat(at, start), at[np.minimum(start + GROUP // 2, len(c) - 1)]))
    order, low, high, middle = last[1]
    return order, low, high, middle, None if wanted is None else np.logical_or.reduceat(wanted[order], np.arange(0, len(c), GROUP))


def _spread(box: np.ndarray, ks: np.ndarray, start: np.ndarray, count: np.ndarray, times: int) -> tuple[np.ndarray, np.ndarray, np.ndarray]:
    """Candidates of boxes, given to each of their ``times`` parts: (part, candidate, where each part's begin)."""
    twice, first = np.repeat(count, times), np.repeat(start, times)
    shift = np.concatenate([[0], np.cumsum(twice)])
    ks = ks[np.arange(shift[-1]) + np.repeat(first - shift[:-1], twice)]
    return np.repeat(np.arange(len(twice)), twice), ks, shift[:-1]


def nearest_in_boxes(x: np.ndarray, c: np.ndarray, wanted: np.ndarray | None = None) -> tuple[np.ndarray, np.ndarray]:
    """The same as :func:`nearest`, for rows in :func:`box_order`: a box of rows only meets centers that can be nearest in it.

    ``wanted`` (which centers are asked for): rows whose box no such center can be nearest in get some other center that can.
    """
    n, dims = x.shape
    if len(c) <= FEW or n <= LEAF:
        return nearest(x, c)
    edges, boxes = boxes_of(x)
    order, low, high, middle, asked = groups_of(c, wanted)
    held = len(low)
    box, ks = np.zeros(held, np.int64), np.arange(held)  # candidates, by box: groups of centers, then centers
    start, count = np.zeros(1, np.int64), np.array([held])
    grouped = held < len(c)
    for level, (lo, hi) in enumerate(boxes[::-1]):
        if level:  # halves begin with what their box has left
            box, ks, start = _spread(box, ks, start, count, 2)
        if grouped and (len(ks) <= LAST * len(lo) or level == len(boxes) - 1):
            first = ks * GROUP
            size = np.minimum(GROUP, len(c) - first)
            at = np.repeat(first - np.cumsum(size) + size, size) + np.arange(size.sum())
            box, ks, grouped = np.repeat(box, size), order[at], False
            count = np.bincount(box, minlength=len(lo))
            start = np.cumsum(count) - count
            low = high = middle = c
            asked = wanted
        near, far = np.zeros(len(ks)), np.zeros(len(ks))
        for j in range(dims):
            a, b = lo[box, j], hi[box, j]
            v = middle[ks, j]
            reach = np.maximum(np.abs(a - v), np.abs(v - b))
            gap = np.maximum(0, np.maximum(a - high[ks, j], low[ks, j] - b) if grouped else np.maximum(a - v, v - b))
            near += gap * gap
            far += reach * reach
        keep = near <= (np.minimum.reduceat(far, start) * (1 + 1e-9))[box]
        box, ks = box[keep], ks[keep]
        count = np.bincount(box, minlength=len(lo))
        start = np.cumsum(count) - count
        if asked is not None:
            some = np.bincount(box, asked[ks], len(lo)) > 0
            keep = some[box]
            keep[start] = True
            box, ks = box[keep], ks[keep]
            count = np.where(some, count, 1)
            start = np.cumsum(count) - count
    size = np.diff(edges)
    out = np.repeat(ks[start], size)
    many = np.flatnonzero(count > 1)
    many = many[np.argsort(count[many], kind="stable")]
    counts, side, a = count[many], int(size.max()), 0
    while a < len(many):
        z = a + max(1, (1 << 18) // (side * int(counts[a]) * (dims if dims >= 8 else 1)))
        z = min(z, int(np.searchsorted(counts, counts[a] * 5 // 4 + 1, side="right")))
        b = many[a:z]
        cand = ks[start[b][:, None] + np.minimum(np.arange(count[b[-1]]), count[b][:, None] - 1)]
        if held < len(c):
            cand.sort(axis=1)  # the first at ties
        rows = np.minimum(edges[b][:, None] + np.arange(side), edges[b + 1][:, None] - 1)
        if dims < 8:
            d = np.zeros((len(b), side, cand.shape[1]))
            for j in range(dims):
                u = x[rows, j][:, :, None] - c[cand, j][:, None]
                d += u * u
        else:  # summed as numpy sums a row
            u = x[rows][:, :, None] - c[cand][:, None]
            d = (u * u).sum(axis=3)
        out[rows] = np.take_along_axis(cand, d.argmin(axis=2), 1)
        a = z
    best = np.empty(n)
    for a in range(0, n, BLOCK):
        best[a : a + BLOCK] = ((x[a : a + BLOCK] - c[out[a : a + BLOCK]]) ** 2).sum(axis=1)
    return out, best


def nearest_of_many(x: np.ndarray, c: np.ndarray, many: int = 500) -> tuple[np.ndarray, np.ndarray]:
    """The same as :func:`nearest`; where there are many centers, rows are put in order for :func:`nearest_in_boxes` first."""
    if len(c) <= many or len(x) <= LEAF:
        return nearest(x, c)
    order = box_order(x)
    out, best = np.empty(len(x), np.int64), np.empty(len(x))
    out[order], best[order] = nearest_in_boxes(x[order], c)
    return out, best


def hash_ids(ids: np.ndarray, seed: int) -> np.ndarray:
    """63-bit hash of ids, the same in every partitioning."""
    x = ids.astype(np.int64).view(np.uint64) + np.uint64((seed * 0x9E3779B97F4A7C15 + 0x632BE59BD9B4E019) % (1 << 64))
    for s, m in ((30, 0xBF58476D1CE4E5B9), (27, 0x94D049BB133111EB)):
        x = (x ^ (x >> np.uint64(s))) * np.uint64(m)
    return ((x ^ (x >> np.uint64(31))) >> np.uint64(1)).astype(np.int64)


class Sums:
    """Per-center sums, counts, distances and (optionally) two random members, of one task."""

    def __init__(self, k: int, dims: int, picks: bool):
        self.n, self.s = np.zeros(k, np.int64), np.zeros((k, dims))
        self.d2, self.d = np.zeros(k), np.zeros(k)
        self.picks = picks
        self.h = np.full((2, k), np.iinfo(np.int64).max)
        self.p = np.zeros((2, k, dims))

    def add(self, x: np.ndarray, i: np.ndarray, d2: np.ndarray, h: np.ndarray | None, weight: np.ndarray | None = None) -> None:
        k = len(self.n)
        w = 1.0 if weight is None else weight
        self.n += np.bincount(i, weight, k).astype(np.int64)
        for j in range(x.shape[1]):
            self.s[:, j] += np.bincount(i, w * x[:, j], k)
        self.d2 += np.bincount(i, w * d2, k)
        self.d += np.bincount(i, w * np.sqrt(d2), k)
        if self.picks:
            for half in (0, 1):  # halves by the hash's lowest bit never give one point twice
                rows = np.flatnonzero((h & 1) == half)
                order = rows[np.argsort(h[rows], kind="stable")[::-1]]
                first = np.full(k, -1)
                first[i[order]] = order
                got = np.flatnonzero(first >= 0)
                got = got[h[first[got]] < self.h[half, got]]
                self.h[half, got] = h[first[got]]
                self.p[half, got] = x[first[got]]

    def batch(self, cids: np.ndarray) -> pa.RecordBatch:
        k = np.flatnonzero(self.n)
        cols = {"cid": cids[k], "n": self.n[k], "d2": self.d2[k], "d": self.d[k]}
        cols |= {f"s{j}": self.s[k, j] for j in range(self.s.shape[1])}
        arrays, names = [pa.array(v) for v in cols.values()], list(cols)
        if self.picks:
            for half in (0, 1):
                has = self.h[half, k] < np.iinfo(np.int64).max
                dims = self.p.shape[2]
                at = pa.array(np.arange(0, len(k) * dims + 1, dims, dtype=np.int32))
                arrays += [pa.array(self.h[half, k], mask=~has), pa.ListArray.from_arrays(at, pa.array(self.p[half, k].ravel()), mask=pa.array(~has))]
                names += [f"h{half}", f"p{half}"]
        return pa.RecordBatch.from_arrays(arrays, names=names)


PACKED = "ids binary, xs binary, dims int"


def pack_kernel(stream: Iterator[pa.RecordBatch], boxes: bool = True) -> Iterator[pa.RecordBatch]:
    """(id, features) of one length as rows of many points: ids and values as bytes, in :func:`box_order` (or, for passes without search, as they come).

    Up to TOGETHER bytes are ordered at once and cut into halves, quarters, ..., so that a row's points lie close together.
    """
    ids: list[np.ndarray] = []
    xs: list[np.ndarray] = []

    def rows() -> Iterator[pa.RecordBatch]:
        i, x = np.concatenate(ids), np.concatenate(xs)
        ids.clear(), xs.clear()
        if boxes:
            order = box_order(x)
            i, x = i[order], x[order]
        stack = [(0, len(x))]
        while stack:
            a, b = stack.pop()
            if b - a > CHUNK:
                m = a + (b - a) // 2
                stack += [(m, b), (a, m)]
                continue
            values = ([i[a:b].tobytes()], pa.binary()), ([x[a:b].tobytes()], pa.binary()), ([x.shape[1]], pa.int32())
            yield pa.RecordBatch.from_arrays([pa.array(*v) for v in values], names=["ids", "xs", "dims"])

    for batch in stream:
        x, at = matrix(batch, xs[0].shape[1] if xs else None)
        if len(x):
            ids.append(taken(batch, "id", at).astype(np.int64, copy=False))
            xs.append(x)
        if sum(v.nbytes for v in xs) >= TOGETHER:
            yield from rows()
    if ids:
        yield from rows()


def points_of(stream: Iterator[pa.RecordBatch], dims: int) -> Iterator[tuple]:
    """(values, ids or None, weights or None, search) of batches of points, or of packed rows (``search``: for their order)."""
    for batch in stream:
        if "xs" in batch.schema.names:
            ids = batch.column("ids") if "ids" in batch.schema.names else [None] * len(batch)
            for i, x in zip(ids, batch.column("xs"), strict=True):
                yield np.frombuffer(x.as_buffer(), float).reshape(-1, dims), None if i is None else np.frombuffer(i.as_buffer(), np.int64), None, nearest_in_boxes
            continue
        x, rows = matrix(batch, dims)
        if len(x):
            yield x, *[taken(batch, n, rows) if n in batch.schema.names else None for n in ("id", "weight")], nearest


def sums_schema(dims: int, picks: bool) -> str:
    out = "cid long, n long, d2 double, d double, " + ", ".join(f"s{j} double" for j in range(dims))
    return out + (", h0 long, p0 array<double>, h1 long, p1 array<double>" if picks else "")


def sum_kernel(shared, picks: bool, seed: int):
    """For mapInArrow over (id, features[, weight]) or packed rows; ``shared`` holds (cids, positions, wanted or None).

    Points of centers that are not wanted are only counted, in a row whose cid is null.
    """

    def run(stream: Iterator[pa.RecordBatch]) -> Iterator[pa.RecordBatch]:
        cids, c, wanted = shared.value
        total, rest = Sums(len(cids), c.shape[1], picks), 0
        for x, ids, weight, search in points_of(stream, c.shape[1]):
            i, d2 = search(x, c, wanted)
            h = hash_ids(ids, seed) if picks else None
            if wanted is not None and not (rows := wanted[i]).all():
                rest += int((~rows).sum()) if weight is None else int(weight[~rows].sum())
                x, i, d2 = x[rows], i[rows], d2[rows]
                h, weight = (None if v is None else v[rows] for v in (h, weight))
            total.add(x, i, d2, h, weight)
        part = total.batch(cids)
        yield part
        if rest:
            some = {"cid": pa.nulls(1, pa.int64()), "n": pa.array([rest])}
            yield pa.RecordBatch.from_arrays([some.get(f.name, pa.nulls(1, f.type)) for f in part.schema], names=part.schema.names)

    return run


def projection_kernel(shared):
    """Rows (parent_cid, t) of points whose nearest parent is open."""

    def run(stream: Iterator[pa.RecordBatch]) -> Iterator[pa.RecordBatch]:
        cids, c, is_open, direction = shared.value
        for x, _, _, search in points_of(stream, c.shape[1]):
            i, _ = search(x, c, is_open)
            rows = is_open[i]
            i, x = i[rows], x[rows]
            yield pa.RecordBatch.from_arrays([pa.array(cids[i]), pa.array((x * direction[i]).sum(axis=1))], names=["parent_cid", "t"])

    return run


def of_open(stream: Iterator[pa.RecordBatch], parents: tuple) -> Iterator[tuple[np.ndarray, np.ndarray]]:
    """(parent's index, projection) of points of open parents, projections measured from the parent's position.

    A point's parent is the nearest one, or the one it is bound to (packed rows with a column ``own``).
    """
    cids, c, is_open, direction = parents
    for x, i, search in with_owners(stream, cids, c.shape[1]):
        if i is None:
            i, _ = search(x, c, is_open)
        rows = is_open[i]
        i, x = i[rows], x[rows]
        yield i, ((x - c[i]) * direction[i]).sum(axis=1)


def with_owners(stream: Iterator[pa.RecordBatch], cids: np.ndarray, dims: int) -> Iterator[tuple]:
    """(values, owner's index or None, search) of points; ``cids`` ascend."""
    for batch in stream:
        owners = batch.column("own") if "own" in batch.schema.names else None
        for j, (x, _, _, search) in enumerate(points_of([batch], dims)):
            yield x, None if owners is None else np.searchsorted(cids, np.frombuffer(owners[j].as_buffer(), np.int64)), search


OWNED = PACKED + ", own binary"


def own_kernel(cid: int):
    """Packed rows whose points are all bound to one cluster."""

    def run(stream: Iterator[pa.RecordBatch]) -> Iterator[pa.RecordBatch]:
        for batch in stream:
            own = [np.full(len(i.as_buffer()) // 8, cid, np.int64).tobytes() for i in batch.column("ids")]
            yield pa.RecordBatch.from_arrays([*batch.columns, pa.array(own, pa.binary())], names=[*batch.schema.names, "own"])

    return run


def children(x: np.ndarray, own: np.ndarray, c: np.ndarray, owners: tuple) -> tuple[np.ndarray, np.ndarray, np.ndarray]:
    """Center's index of each point among the two of its own cluster (the first at ties), squared distance, and whether there are two.

    ``owners``: cluster ids (ascending) and the indices of their first and second center, equal where a cluster is not open.
    """
    at = np.searchsorted(owners[0], own)
    a, b = owners[1][at], owners[2][at]
    da, db = np.zeros(len(x)), np.zeros(len(x))
    for j in range(x.shape[1]):
        v = np.ascontiguousarray(x[:, j])
        for k, d in ((a, da), (b, db)):
            u = v - c[k, j]
            d += u * u
    return np.where(da <= db, a, b), np.minimum(da, db), a != b


def bound_sum_kernel(shared, seed: int | None):
    """:func:`sum_kernel` over packed rows with owners; ``shared`` holds (cids, positions, owners). Picks (``seed``) by MD5, of open clusters only."""
    from gausplit.sources.md5 import Texts

    def run(stream: Iterator[pa.RecordBatch]) -> Iterator[pa.RecordBatch]:
        cids, c, owners = shared.value
        total = Sums(len(cids), c.shape[1], seed is not None)
        for batch in stream:
            for (x, ids, _, _), own in zip(points_of([batch], c.shape[1]), batch.column("own"), strict=True):
                i, d2, two = children(x, np.frombuffer(own.as_buffer(), np.int64), c, owners)
                h = None
                if seed is not None:
                    h = np.full(len(x), np.iinfo(np.int64).max)
                    u, v = Texts(pa.array(ids[two])).slices(f"pick{seed}")
                    h[two] = u.astype(np.int64) << 16 | v.astype(np.int64) >> 16
                total.add(x, i, d2, h)
        yield total.batch(cids)

    return run


def rebind_kernel(shared):
    """Packed rows with owners: points of split clusters go to their center, all others stay. ``shared``: (cids, positions, owners, split ids)."""

    def run(stream: Iterator[pa.RecordBatch]) -> Iterator[pa.RecordBatch]:
        cids, c, owners, split = shared.value
        for batch in stream:
            new = []
            for (x, _, _, _), own in zip(points_of([batch], c.shape[1]), batch.column("own"), strict=True):
                own = np.frombuffer(own.as_buffer(), np.int64)
                new.append(np.where(np.isin(own, split), cids[children(x, own, c, owners)[0]], own).tobytes())
            yield pa.RecordBatch.from_arrays([*[batch.column(n) for n in ("ids", "xs", "dims")], pa.array(new, pa.binary())], names=["ids", "xs", "dims", "own"])

    return run


def bound_projection_kernel(shared):
    """:func:`projection_kernel` over packed rows with owners."""

    def run(stream: Iterator[pa.RecordBatch]) -> Iterator[pa.RecordBatch]:
        for i, t in of_open(stream, shared.value):
            yield pa.RecordBatch.from_arrays([pa.array(shared.value[0][i]), pa.array(t)], names=["parent_cid", "t"])

    return run


HELD = 1 << 22  # projections a task holds before it sends them on


def moments_kernel(shared):
    """Rows (parent_cid, n, s, ss, low, high) of one task's projections."""

    def run(stream: Iterator[pa.RecordBatch]) -> Iterator[pa.RecordBatch]:
        parents = shared.value
        k = len(parents[0])
        n, s, ss, low, high = np.zeros(k, np.int64), np.zeros(k), np.zeros(k), np.full(k, np.inf), np.full(k, -np.inf)
        for i, t in of_open(stream, parents):
            n += np.bincount(i, minlength=k)
            s += np.bincount(i, t, k)
            ss += np.bincount(i, t * t, k)
            np.minimum.at(low, i, t)
            np.maximum.at(high, i, t)
        at = np.flatnonzero(n)
        yield pa.RecordBatch.from_arrays([pa.array(v[at]) for v in (parents[0], n, s, ss, low, high)], names=["parent_cid", "n", "s", "ss", "low", "high"])

    return run


def pieces_kernel(shared):
    """Rows (parent_cid, cell, ts): one task's projections as bytes, by parent; of parents in several cells standardised, by range.

    ``shared`` holds the parents and, by parent, mean, deviation and number of cells (None: one cell each, values as they are).
    """

    def run(stream: Iterator[pa.RecordBatch]) -> Iterator[pa.RecordBatch]:
        parents, grid = shared.value
        first = np.arange(len(parents[0])) if grid is None else np.cumsum(grid[2]) - grid[2]
        held: list[tuple] = []

        def send() -> pa.RecordBatch:
            at, t = (np.concatenate(v) for v in zip(*held, strict=True))
            held.clear()
            order = np.argsort(at, kind="stable")
            at, t = at[order], t[order]
            edge = np.concatenate([[0], np.flatnonzero(np.diff(at)) + 1, [len(at)]]) if len(at) else np.zeros(1, np.int64)
            key = at[edge[:-1]]
            owner = np.searchsorted(first, key, side="right") - 1
            ts = pa.Array.from_buffers(pa.binary(), len(key), [None, pa.py_buffer((8 * edge).astype(np.int32)), pa.py_buffer(t)])
            return pa.RecordBatch.from_arrays([pa.array(parents[0][owner]), pa.array(key - first[owner]), ts], names=["parent_cid", "cell", "ts"])

        for i, t in of_open(stream, parents):
            if grid is not None:
                mean, dev, cells = grid
                t = (t - mean[i]) / dev[i]
                share = 1 / (1 + np.exp(-1.702 * np.clip(t, -40, 40)))  # rises with t, about even for normal values
                i = first[i] + np.minimum((share * cells[i]).astype(np.int64), cells[i] - 1)
            held.append((i, t))
            if sum(len(v[0]) for v in held) >= HELD:
                yield send()
        if held:
            yield send()

    return run


def cell_sums_kernel(sizes):
    """Rows (parent_cid, cell, pieces) to (parent_cid, cell, n, s, gap, parts): a cell's summands as if it were the lowest, and what each rank below adds.

    ``sizes`` (shared: parents and their n) is None where every cell is a whole cluster: values are standardised here, s is null without spread.
    """
    from gausplit.functions.normal import log_tails

    def run(stream: Iterator[pa.RecordBatch]) -> Iterator[pa.RecordBatch]:
        for b in stream:
            if not len(b):
                continue
            lists, cid = b.column("pieces"), b.column("parent_cid").to_numpy()
            parts = lists.value_lengths().to_numpy()
            pieces = lists.flatten()
            ends = np.frombuffer(pieces.buffers()[1], np.int32)[pieces.offset : pieces.offset + len(pieces) + 1].astype(np.int64)
            t = np.frombuffer(pieces.buffers()[2], np.uint8)[ends[0] : ends[-1]].view(float)
            edge = (ends[np.concatenate([[0], np.cumsum(parts)])] - ends[0]) // 8
            n = np.diff(edge)
            at, start = np.repeat(np.arange(len(n)), n), edge[:-1]
            t = t[np.lexsort((t, at))]
            flat = np.zeros(len(n), bool)
            if sizes is None:
                whole, flat = n, t[start] == t[edge[1:] - 1]
                t = t - (np.add.reduceat(t, start) / n)[at]
                dev = np.sqrt(np.add.reduceat(t * t, start) / np.maximum(1, n - 1))
                t = t / np.where(flat, 1.0, dev)[at]
            else:
                whole = sizes.value[1][np.searchsorted(sizes.value[0], cid)]
            rank = np.arange(1, len(t) + 1) - start[at]
            low, up = log_tails(t)
            s = np.add.reduceat((2 * rank - 1) * low + (2 * (whole[at] - rank) + 1) * up, start)
            gap = np.add.reduceat(low - up, start)
            yield pa.RecordBatch.from_arrays([b.column("parent_cid"), b.column("cell"), pa.array(n), pa.array(s, mask=flat), pa.array(gap), pa.array(parts.astype(np.int64))], names=["parent_cid", "cell", "n", "s", "gap", "parts"])

    return run


class Slices:
    """Projections of one task's points, by open cluster, and their tests."""

    def __init__(self, parents: np.ndarray, is_open: np.ndarray, direction: np.ndarray):
        self.c, self.is_open, self.direction = parents, is_open, direction
        self.at: list[np.ndarray] = []
        self.t: list[np.ndarray] = []

    def add(self, x: np.ndarray, search=nearest) -> None:
        i, _ = search(x, self.c, self.is_open)
        rows = self.is_open[i]
        i, x = i[rows], x[rows]
        self.at.append(i.astype(np.int32))
        self.t.append((x * self.direction[i]).sum(axis=1))

    def tests(self, cids: np.ndarray, min_samples: int, correction: str) -> list[tuple[int, int, float | None]]:
        """(parent, n, statistic or None) of every slice."""
        from gausplit.functions.normal import anderson_darling

        if not self.at:
            return []
        at, t = np.concatenate(self.at), np.concatenate(self.t)
        order = np.argsort(at, kind="stable")
        at, t = at[order], t[order]
        rows = []
        for v in np.split(np.arange(len(at)), np.flatnonzero(np.diff(at)) + 1) if len(at) else []:
            a = anderson_darling(t[v[0] : v[-1] + 1], correction) if len(v) >= min_samples else np.nan
            rows.append((int(cids[at[v[0]]]), len(v), None if np.isnan(a) else a))
        return rows


def slice_test_kernel(shared, min_samples: int, correction: str):
    """Each task tests its own slice of every open cluster: rows (parent_cid, n, a2_star or null)."""

    def run(stream: Iterator[pa.RecordBatch]) -> Iterator[pa.RecordBatch]:
        cids, c, is_open, direction = shared.value
        slices = Slices(c, is_open, direction)
        for x, _, _, search in points_of(stream, c.shape[1]):
            slices.add(x, search)
        rows = slices.tests(cids, min_samples, correction)
        cols = list(zip(*rows, strict=True)) if rows else [[], [], []]
        yield pa.RecordBatch.from_arrays([pa.array(list(v), t) for v, t in zip(cols, (pa.int64(), pa.int64(), pa.float64()), strict=True)], names=["parent_cid", "n", "a2_star"])

    return run


def refine_test_kernel(shared, seed: int, min_samples: int, correction: str):
    """One read for two steps: sums and picks of the centers in play (kind 0), and slice tests of the parents (kind 1)."""

    def run(stream: Iterator[pa.RecordBatch]) -> Iterator[pa.RecordBatch]:
        (kids, k), (cids, c, is_open, direction) = shared.value
        total, slices = Sums(len(kids), k.shape[1], True), Slices(c, is_open, direction)
        for x, ids, _, search in points_of(stream, c.shape[1]):
            i, d2 = search(x, k)
            total.add(x, i, d2, hash_ids(ids, seed))
            slices.add(x, search)
        part = total.batch(kids)
        yield pa.RecordBatch.from_arrays([pa.array(np.zeros(len(part), np.int32)), pa.nulls(len(part), pa.float64()), *part.columns], names=["kind", "a2_star", *part.schema.names])
        rows = slices.tests(cids, min_samples, correction)
        n = len(rows)
        given = {"kind": pa.array(np.ones(n, np.int32)), "a2_star": pa.array([r[2] for r in rows], pa.float64()), "cid": pa.array([r[0] for r in rows], pa.int64()), "n": pa.array([r[1] for r in rows], pa.int64())}
        out = [given.get(f.name, pa.nulls(n, f.type)) for f in part.schema]
        yield pa.RecordBatch.from_arrays([given["kind"], given["a2_star"], *out], names=["kind", "a2_star", *part.schema.names])

    return run
