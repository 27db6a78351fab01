"""Numpy kernels that run inside one box.  Nothing here knows Spark.

Distances are sums of squared differences in the order of the dimensions; neighbours are ordered by (distance, id).
Memory is bounded by ``CELLS`` matrix entries at a time.
"""

from __future__ import annotations

import math
from collections.abc import Iterator, Sequence

import numpy as np

LEAF = 192
CELLS = 1 << 21
INF = np.inf


def leaves(x: np.ndarray, size: int = LEAF) -> list[np.ndarray]:
    """Index arrays of a recursive median split on the widest side."""
    out: list[np.ndarray] = []
    stack = [np.arange(len(x))]
    while stack:
        at = stack.pop()
        if len(at) <= size:
            if len(at):
                out.append(at)
            continue
        part = x[at]
        axis = int(np.argmax(part.max(axis=0) - part.min(axis=0)))
        half = len(at) // 2
        order = np.argpartition(part[:, axis], half)
        stack += [at[order[half:]], at[order[:half]]]
    return out


def squares(a: np.ndarray, b: np.ndarray) -> np.ndarray:
    """Matrix of squared distances."""
    total = np.zeros((len(a), len(b)))
    for j in range(a.shape[1]):
        gap = a[:, j][:, None] - b[:, j][None, :]
        total += np.multiply(gap, gap, out=gap)
    return total


class Index:
    """Points in leaves with bounding boxes, for exact k-nearest-neighbour search."""

    def __init__(self, ids: np.ndarray, x: np.ndarray):
        self.ids, self.x = ids, x
        self.leaves = leaves(x)
        self.lo = np.array([x[at].min(axis=0) for at in self.leaves]).reshape(len(self.leaves), x.shape[1])
        self.hi = np.array([x[at].max(axis=0) for at in self.leaves]).reshape(len(self.leaves), x.shape[1])
        self.evaluated = 0

    def search(self, ids: np.ndarray, x: np.ndarray, k: int, bound: np.ndarray | None = None) -> tuple[np.ndarray, np.ndarray]:
        """Ids (-1 where there is none) and distances (inf) of the k nearest points of each query but itself.

        ``bound``: for each query a distance beyond which nothing is wanted.
        """
        out_id, out_d = np.full((len(x), k), -1, dtype=np.int64), np.full((len(x), k), INF)
        if not len(self.ids):
            return out_id, out_d
        for at in leaves(x):
            reach = self._reach(ids[at], x[at], k)
            if bound is not None:
                reach = np.minimum(reach, bound[at])
            # queries of like reach together; far ones don't widen the search of the others
            order = np.argsort(reach, kind="stable")
            base = max(float(reach[order[len(order) // 2]]), 1e-300)
            finite = np.isfinite(reach)
            level = np.full(len(reach), 1e6)
            level[finite] = np.ceil(np.log2(np.maximum(reach[finite] / base, 1.0)))
            for step in np.unique(level):
                some = at[level == step]
                self._block(ids[some], x[some], reach[level == step], k, some, out_id, out_d)
        return out_id, out_d

    def _near(self, lo: np.ndarray, hi: np.ndarray, reach: float) -> np.ndarray:
        gap = np.maximum(np.maximum(self.lo - hi, lo - self.hi), 0.0)
        return np.flatnonzero((gap * gap).sum(axis=1) <= reach * reach * (1 + 1e-9) + 1e-300) if np.isfinite(reach) else np.arange(len(self.leaves))

    def _reach(self, ids: np.ndarray, x: np.ndarray, k: int) -> np.ndarray:
        """An upper bound of each query's k-th distance, from the leaves next to it."""
        gap = np.maximum(np.maximum(self.lo - x.max(axis=0), x.min(axis=0) - self.hi), 0.0)
        near = np.argsort((gap * gap).sum(axis=1), kind="stable")
        got: list[np.ndarray] = []
        count = 0
        for leaf in near:
            got.append(self.leaves[leaf])
            count += len(self.leaves[leaf])
            if count > k:
                break
        at = np.concatenate(got)
        d = squares(x, self.x[at])
        self.evaluated += d.size
        d[self.ids[at][None, :] == ids[:, None]] = INF
        if len(at) < k:
            return np.full(len(x), INF)
        return np.sqrt(np.partition(d, k - 1, axis=1)[:, k - 1]) * (1 + 1e-12)

    def _block(self, ids: np.ndarray, x: np.ndarray, reach: np.ndarray, k: int, into: np.ndarray, out_id: np.ndarray, out_d: np.ndarray) -> None:
        low, high, most = x.min(axis=0), x.max(axis=0), float(reach.max())
        near = self._near(low, high, most)
        if not len(near):
            return
        at = np.concatenate([self.leaves[i] for i in near])
        if np.isfinite(most):  # of these leaves only points that some query may reach
            gap = np.maximum(np.maximum(self.x[at] - high, low - self.x[at]), 0.0)
            at = at[(gap * gap).sum(axis=1) <= most * most * (1 + 1e-9) + 1e-300]
        own, there = self.ids[at], self.x[at]
        step = max(1, CELLS // max(len(at), 1))
        for lo in range(0, len(x), step):
            d = squares(x[lo : lo + step], there)
            self.evaluated += d.size
            d[own[None, :] == ids[lo : lo + step, None]] = INF
            best_id, best_d = least(own, d, k)
            out_id[into[lo : lo + step]], out_d[into[lo : lo + step]] = best_id, best_d


def least(ids: np.ndarray, d: np.ndarray, k: int) -> tuple[np.ndarray, np.ndarray]:
    """The k least of each row of squared distances by (distance, id), as ids and distances."""
    n, m = d.shape
    out_id, out_d = np.full((n, k), -1, dtype=np.int64), np.full((n, k), INF)
    take = min(k, m)
    if not take:
        return out_id, out_d
    kth = np.partition(d, take - 1, axis=1)[:, take - 1]
    rows, cols = np.nonzero(d <= kth[:, None])  # ties of the k-th included
    found = d[rows, cols]
    if len(rows) == n * take:  # no such ties: a sort of each row, and again by id where distances agree within it
        near, far = ids[cols].reshape(n, take), found.reshape(n, take)
        order = np.argsort(far, axis=1)
        near, far = np.take_along_axis(near, order, axis=1), np.take_along_axis(far, order, axis=1)
        tied = np.flatnonzero((far[:, 1:] == far[:, :-1]).any(axis=1))
        if len(tied):
            near[tied] = np.take_along_axis(near[tied], np.lexsort((near[tied], far[tied])), axis=1)
        ok = np.isfinite(far)
        out_id[:, :take] = np.where(ok, near, -1)
        out_d[:, :take] = np.sqrt(far)
        return out_id, out_d
    order = np.lexsort((ids[cols], found, rows))
    rows, cols, found = rows[order], cols[order], found[order]
    count = np.bincount(rows, minlength=n)
    rank = np.arange(len(rows)) - (np.cumsum(count) - count)[rows]
    keep = rank < take
    rows, cols, rank, found = rows[keep], cols[keep], rank[keep], found[keep]
    ok = np.isfinite(found)
    out_id[rows[ok], rank[ok]] = ids[cols[ok]]
    out_d[rows[ok], rank[ok]] = np.sqrt(found[ok])
    return out_id, out_d


def outermost(ids: np.ndarray, x: np.ndarray, k: int, few: int = 64) -> tuple[np.ndarray, np.ndarray]:
    """Rows whose balls of their k-th distance may reach farthest out along some dimension, the farthest included, and these
    distances.  Bounds from the nearest leaves rule out the others without a search."""
    index, kdist = Index(ids, x), np.full(len(x), np.nan)
    most = np.full(len(x), INF)
    for at in index.leaves:
        most[at] = index._reach(ids[at], x[at], k)

    def search(rows: np.ndarray) -> None:
        rows = rows[np.isnan(kdist[rows])]
        kdist[rows] = index.search(ids[rows], x[rows], k)[1][:, -1]

    for j in range(x.shape[1]):
        for side in (-x[:, j], x[:, j]):
            far = side + most
            first = np.argpartition(-far, few)[:few] if len(x) > few else np.arange(len(x))
            search(first)
            search(np.flatnonzero(far >= np.max(side[first] + kdist[first], initial=-INF)))
    at = np.flatnonzero(~np.isnan(kdist))
    return at, kdist[at]


def merge(ids: np.ndarray, d: np.ndarray, more_ids: np.ndarray, more_d: np.ndarray) -> tuple[np.ndarray, np.ndarray, np.ndarray]:
    """The k best of two neighbour lists of each row, by (distance, id), and their places in both lists on end, flattened;
    no point stands in both."""
    k = ids.shape[1]
    every, dist = np.concatenate([ids, more_ids], axis=1), np.concatenate([d, more_d], axis=1)
    rows = np.repeat(np.arange(len(ids)), every.shape[1])
    order = np.lexsort((np.where(every.ravel() < 0, np.iinfo(np.int64).max, every.ravel()), dist.ravel(), rows)).reshape(len(ids), -1)[:, :k]
    return every.ravel()[order], dist.ravel()[order], order


def sparsest(x: np.ndarray, take: int, k: int) -> np.ndarray:
    """Rows of the ``take`` points with the fewest others in the grid cells around them: where large scores are likely.

    The grid is over the at most three widest dimensions, with about k + 1 points a cell.
    """
    if len(x) <= take:
        return np.arange(len(x))
    span = x.max(axis=0) - x.min(axis=0)
    axes = [j for j in np.argsort(-span, kind="stable")[:3] if span[j] > 0]
    if not axes:
        return np.arange(take)
    n = max(1, int((len(x) / (k + 1)) ** (1 / len(axes))))
    code = np.stack([np.minimum(((x[:, j] - x[:, j].min()) / span[j] * n).astype(np.int64), n - 1) for j in axes], axis=1)
    stride = (n + 2) ** np.arange(len(axes))
    cells, inverse, count = np.unique((code + 1) @ stride, return_inverse=True, return_counts=True)
    around = np.zeros(len(cells), dtype=np.int64)
    for step in np.ndindex(*(3,) * len(axes)):
        at = cells + (np.array(step) - 1) @ stride
        place = np.minimum(np.searchsorted(cells, at), len(cells) - 1)
        around += np.where(cells[place] == at, count[place], 0)
    return np.argsort(around[inverse.ravel()], kind="stable")[:take]


def closest_pair(x: np.ndarray) -> float:
    """Least distance of two points; inf for fewer than two.

    Neighbours in a sort by each dimension give an upper bound.  Cells of that side are halved as long as one of them is
    crowded, for then a pair in it is closer; after that a point meets only those of its own and the next cells.
    """
    m, d = x.shape
    if m < 2:
        return INF
    best = min(_adjacent(x[np.lexsort(np.roll(x, -j, axis=1).T[::-1])]) for j in range(d))
    span = x.max(axis=0) - x.min(axis=0)
    axes = np.argsort(-span, kind="stable")[:4]
    axes = axes[span[axes] > 0]
    while best > 0 and len(axes):
        side = max(best, float(span[axes].max()) / 2**20)  # cells stay whole numbers
        cell = np.floor((x[:, axes] - x[:, axes].min(axis=0)) / side).astype(np.int64)
        order = np.lexsort((*x[:, axes].T[::-1], *cell.T[::-1]))
        cell, y = cell[order], x[order]
        new = np.concatenate([[True], (cell[1:] != cell[:-1]).any(axis=1)])
        closer = min(best, _adjacent(y))
        if np.diff(np.append(np.flatnonzero(new), m)).max() <= 64 or closer > best * 0.9:
            return _in_cells(y, cell, new, closer)
        best = closer
    return best


def _adjacent(y: np.ndarray) -> float:
    return float(np.sqrt(((y[1:] - y[:-1]) ** 2).sum(axis=1).min()))


def _in_cells(y: np.ndarray, cell: np.ndarray, new: np.ndarray, best: float) -> float:
    """The closest pair of points sorted by cell, no cell's side being less than ``best``; crowded cells go to the index."""
    stride = np.cumprod(np.concatenate([[1], (cell.max(axis=0) + 3)[:-1]]))
    at = np.flatnonzero(new)
    code, size = (cell[at] + 1) @ stride, np.diff(np.append(at, len(y)))
    rank = np.argsort(code, kind="stable")
    code, first, size = code[rank], at[rank], size[rank]
    ahead = [s for s in (np.array(step) - 1 for step in np.ndindex(*(3,) * cell.shape[1])) if tuple(s) >= (0,) * len(s)]
    pairs, work = [], 0
    for step in ahead:
        to = np.minimum(np.searchsorted(code, code + step @ stride), len(code) - 1)
        hit = np.flatnonzero(code[to] == code + step @ stride)
        pairs.append((hit, to[hit]))
        work += int((size[hit] * size[to[hit]]).sum())
    if work > 4000 * len(y) + CELLS:
        ids = np.arange(len(y))
        return min(best, float(Index(ids, y).search(ids, y, 1, np.full(len(y), best))[1].min()))
    for here, there in pairs:
        n = size[here] * size[there]
        total = np.cumsum(n)
        for lo in range(0, int(total[-1]) if len(total) else 0, CELLS):
            k = np.arange(lo, min(lo + CELLS, int(total[-1])))
            p = np.searchsorted(total, k, side="right")
            k = k - (total - n)[p]
            i, j = first[here[p]] + k // size[there[p]], first[there[p]] + k % size[there[p]]
            other = i != j
            if other.any():
                best = min(best, float(np.sqrt(((y[i[other]] - y[j[other]]) ** 2).sum(axis=1).min())))
    return best


def divide(a: np.ndarray, b: np.ndarray) -> np.ndarray:
    """a / b with x / 0 = inf and inf / inf = 1."""
    with np.errstate(divide="ignore", invalid="ignore"):
        out = a / b
    return np.where(np.isinf(a) & np.isinf(b), 1.0, np.where(b == 0, INF, out))


#: (dimension without cuts, cut dimension, slope, least and largest of the first less slope times the second over all points)
Line = tuple[int, int, float, float, float]


def faces(lo: Sequence[float], hi: Sequence[float], within: Sequence[tuple[float, float]], axes: Sequence[int], pieces: int | float, lines: Sequence[Line] | None = None, most: int | None = None) -> Iterator[tuple[int, int, np.ndarray, np.ndarray]]:
    """(axis, side, lows, highs) of each inner face, cut into ``pieces`` along every other cut axis.

    A ``pieces`` that isn't a whole number is a length: then the widest side of a face, in any dimension, is halved until all are
    that short or there are ``most`` (``MOST_PIECES``).  lo/hi: the box, infinite where it has no neighbour.  within: the finite extent of each dimension.  lines: what lies
    between two points keeps between the two lines of a slope that enclose all points, so in a dimension without cuts a
    piece is no wider than what all lines over it leave.
    """
    d = len(within)
    for axis in axes:
        for side, edge in enumerate((lo[axis], hi[axis])):
            if not np.isfinite(edge):
                continue
            ends = np.array([[edge, edge] if j == axis else [lo[j] if np.isfinite(lo[j]) else within[j][0], hi[j] if np.isfinite(hi[j]) else within[j][1]] for j in range(d)])
            if isinstance(pieces, float):
                _between(ends[None, :, 0], ends[None, :, 1], lines)
                number = _halved(ends[:, 1] - ends[:, 0], pieces, most or MOST_PIECES)
            else:
                number = [pieces if j in axes and j != axis else 1 for j in range(d)]
            grids = []
            for (a, b), n in zip(ends.tolist(), number, strict=True):
                cuts = a + (b - a) * np.arange(n + 1) / n
                cuts[-1] = b
                grids.append(np.stack([cuts[:-1], cuts[1:]], axis=1))
            mesh = np.meshgrid(*[np.arange(len(g)) for g in grids], indexing="ij")
            flat = [m.ravel() for m in mesh]
            lows, highs = (np.stack([g[f, e] for g, f in zip(grids, flat, strict=True)], axis=1) for e in (0, 1))
            there = _between(lows, highs, lines)
            yield axis, side, lows[there], highs[there]


def _between(lows: np.ndarray, highs: np.ndarray, lines: Sequence[Line] | None) -> np.ndarray:
    """Narrow the sides of pieces, in place, to what lies between the lines; which pieces have anything there."""
    there = np.ones(len(lows), dtype=bool)
    for r, i, slope, least_, most in lines or ():
        ends = np.stack([slope * lows[:, i], slope * highs[:, i]])
        lows[:, r] = np.maximum(lows[:, r], ends.min(axis=0) + least_)
        highs[:, r] = np.minimum(highs[:, r], ends.max(axis=0) + most)
        there &= lows[:, r] <= highs[:, r]
        highs[:, r] = np.maximum(highs[:, r], lows[:, r])
    return there


#: Pieces of a face at most, and in a first look that decides whether more are worth their cost.
MOST_PIECES, FEW_PIECES = 512, 32


def _halved(widths: np.ndarray, fine: float, most: int) -> list[int]:
    number = np.ones(len(widths), dtype=np.int64)
    while 2 * number.prod() <= most:
        j = int(np.argmax(widths / number))
        if widths[j] / number[j] <= fine:
            break
        number[j] *= 2
    return number.tolist()


def unsafe_mask(x: np.ndarray, k: int, lo: Sequence[float], hi: Sequence[float], within: Sequence[tuple[float, float]], axes: Sequence[int], pieces: int | float = 1, use_index: bool = True, mode: str = "clamped", lines: Sequence[Line] | None = None, most: int | None = None, tree: list[np.ndarray] | None = None) -> np.ndarray:
    """Bit 2 * axis + side set where a point may be a neighbour of something beyond that face.

    A piece's bound is the k-th least farthest distance to it of any point of the box; a point farther from the piece than
    the bound is no neighbour of what lies beyond.  With the index a piece only looks at leaves that can matter: all pieces
    look at their nearest leaf at once, then at the next one as long as it can lower the bound.  ``tree``: the leaves, if they are known.
    """
    mask = np.zeros(len(x), dtype=np.int64)
    if len(x) < k:
        for axis, side, _, _ in faces(lo, hi, within, axes, 1):
            mask |= np.int64(1) << (2 * axis + side)
        return mask
    tree = _tree(x, use_index) if tree is None else tree
    width = max(map(len, tree))
    low = np.array([x[at].min(axis=0) for at in tree])
    high = np.array([x[at].max(axis=0) for at in tree])
    member = np.stack([np.concatenate([at, np.full(width - len(at), at[0])]) for at in tree])
    real = np.stack([np.arange(width) < len(at) for at in tree])
    step = max(1, CELLS // max(width, len(tree)) // 2)
    for axis, side, lows, highs in faces(lo, hi, within, axes, pieces, lines, most):
        marked = np.zeros(len(x), dtype=bool)
        for first in range(0, len(lows), step):
            a, b = lows[first : first + step], highs[first : first + step]
            near = _gaps(a, b, low, high)
            bound = _piece_bounds(x, k, a, b, _least_far(a, b, low, high), member, real, step)
            if mode == "perp":
                marked |= np.abs(x[:, axis] - a[0, axis]) <= bound.max()
                continue
            meets = near <= bound[:, None]
            whole = (_gaps(a, b, high, low) <= bound[:, None]).any(axis=0)  # its farthest corner is in reach of a piece
            for leaf in np.flatnonzero(whole):
                marked[tree[leaf]] = True
            for leaf in np.flatnonzero(meets.any(axis=0) & ~whole):
                some, at = np.flatnonzero(meets[:, leaf]), tree[leaf]
                at = at[~marked[at]]
                if len(at):
                    total = np.zeros((len(some), len(at)))
                    for j in range(x.shape[1]):
                        gap = np.maximum(np.maximum(a[some, j][:, None] - x[at, j], x[at, j] - b[some, j][:, None]), 0.0)
                        total += gap * gap
                    marked[at[(np.sqrt(total) <= bound[some][:, None]).any(axis=0)]] = True
        mask[marked] |= np.int64(1) << (2 * axis + side)
    return mask


def _tree(x: np.ndarray, use_index: bool) -> list[np.ndarray]:
    return leaves(x) if use_index and len(x) > LEAF else [np.arange(len(x))]


def unsafe_auto(x: np.ndarray, k: int, lo: Sequence[float], hi: Sequence[float], within: Sequence[tuple[float, float]], axes: Sequence[int], use_index: bool = True, mode: str = "clamped", lines: Sequence[Line] | None = None, patient: bool = False) -> tuple[np.ndarray, int]:
    """The mask with pieces as short as the box's density asks for, and how many there were.

    Finer pieces are halves of coarse ones, so they can only make more points safe; where a few pieces find hardly any safe
    point, many are not tried, unless ``patient``: beside an empty space only short pieces tell points apart.
    """
    fine = auto_pieces(x, k, lo, hi, within, axes)
    count = lambda most: sum(len(f[2]) for f in faces(lo, hi, within, axes, fine, lines, most))
    tree = _tree(x, use_index) if len(x) else None
    if patient:
        return unsafe_mask(x, k, lo, hi, within, axes, fine, use_index, mode, lines, None, tree), count(MOST_PIECES)
    mask, few, many = unsafe_mask(x, k, lo, hi, within, axes, fine, use_index, mode, lines, FEW_PIECES, tree), count(FEW_PIECES), count(MOST_PIECES)
    if many == few or (mask == 0).mean() < 0.05:
        return mask, few
    return unsafe_mask(x, k, lo, hi, within, axes, fine, use_index, mode, lines, None, tree), many


def _gaps(a: np.ndarray, b: np.ndarray, low: np.ndarray, high: np.ndarray) -> np.ndarray:
    """Distances of pieces [a, b] to leaves' boxes; with ``low`` and ``high`` changed for each other, to the farthest place in these."""
    total = np.zeros((len(a), len(low)))
    for j in range(a.shape[1]):
        gap = np.maximum(np.maximum(low[:, j] - b[:, j][:, None], a[:, j][:, None] - high[:, j]), 0.0)
        total += gap * gap
    return np.sqrt(total)


def _least_far(a: np.ndarray, b: np.ndarray, low: np.ndarray, high: np.ndarray) -> np.ndarray:
    """A lower bound of the farthest distance to each piece [a, b] of any point of each leaf."""
    total = np.zeros((len(a), len(low)))
    for j in range(a.shape[1]):
        first, last = a[:, j][:, None], b[:, j][:, None]
        at = np.clip(first + (last - first) / 2, low[:, j], high[:, j])
        far = np.maximum(np.abs(at - first), np.abs(at - last))
        total += far * far
    return np.sqrt(total) * (1 - 1e-9)


def _piece_bounds(x: np.ndarray, k: int, a: np.ndarray, b: np.ndarray, near: np.ndarray, member: np.ndarray, real: np.ndarray, step: int) -> np.ndarray:
    """Of each piece the k-th least farthest distance of any point."""
    order = np.argsort(near, axis=1, kind="stable")
    best = np.full((len(a), k), INF)
    active = np.arange(len(a))
    for turn in range(near.shape[1]):
        leaf = order[active, turn]
        active = active[near[active, leaf] <= best[active, k - 1]]
        if not len(active):
            break
        for lo in range(0, len(active), step):
            some = active[lo : lo + step]
            leaf = order[some, turn]
            total = np.zeros((len(some), member.shape[1]))
            for j in range(x.shape[1]):
                here = x[member[leaf], j]
                far = np.maximum(np.abs(here - a[some, j][:, None]), np.abs(here - b[some, j][:, None]))
                total += far * far
            total = np.where(real[leaf], np.sqrt(total), INF)
            both = np.concatenate([best[some], total], axis=1)
            best[some] = np.sort(np.partition(both, k - 1, axis=1)[:, :k], axis=1)
    return best[:, k - 1]


def auto_pieces(x: np.ndarray, k: int, lo: Sequence[float], hi: Sequence[float], within: Sequence[tuple[float, float]], axes: Sequence[int]) -> float:
    """Pieces of about a quarter of a typical k-distance, from the box's mean density over the cut dimensions: the length of one."""
    spans = np.array([(hi[j] if np.isfinite(hi[j]) else within[j][1]) - (lo[j] if np.isfinite(lo[j]) else within[j][0]) for j in axes])
    spans = spans[spans > 0]
    if not len(spans) or not len(x):
        return INF
    return float((np.prod(spans) * (k + 1) / len(x)) ** (1 / len(spans))) / 4


#: Points of a grid of the density rule, its expected points a cell as shares of k, and the cells it has at most.
GRID_ROWS, GRID_SHARES, GRID_CELLS = 16_384, (1 / 100, 1 / 20), 1 << 21
#: Least k of the grids; the cells of a smaller one cost more than its searches.
GRID_K = 3
#: Blocks that a k-distance is bounded by at most, and those that a mean distance is: cells on each side of the middle one.
WIDEST, MEANS = 16, (1, 2, 3)


def sparse_scores(x: np.ndarray, lo: np.ndarray, hi: np.ndarray, ct: float, k: int) -> np.ndarray:
    """Points whose score is surely less than ``ct``, by counts of cells and without a search.

    A place with k + 1 points has zero reachability and a score of 1.  Else, of a point p with k + 1 points in the cells up to m around its own, r bounds the k-distance, and
    2 r that of each neighbour, so no reachability exceeds 2 r.  If b points lie in the cells up to j around a neighbour, k + 1 - b of its own k are at least j sides
    away; that bounds its mean distance, and so its mean reachability, from below.  The score is at most 2 r over the least such bound of all cells that p's ball
    meets.  lo/hi: the region of which all points are given; nothing is said of points near its border.  Up to three dimensions.
    """
    m, d = x.shape
    out = np.zeros(m, dtype=bool)
    if m <= k or not ct > 1:
        return out
    order = np.lexsort(x.T[::-1])
    new = np.concatenate([[True], (x[order[1:]] != x[order[:-1]]).any(axis=1)])
    size = np.diff(np.append(np.flatnonzero(new), m))
    out[order] = np.repeat(size > k, size)
    if d > 3 or k < GRID_K:
        return out
    for at in leaves(x, GRID_ROWS):
        for share in GRID_SHARES:
            left = at[~out[at]]
            if not len(left):
                break
            out[left] = _grid_pruned(x, x[left], len(at), lo, hi, ct, k, share * k)
    return out


def _grid_pruned(x: np.ndarray, own: np.ndarray, rows: int, lo: np.ndarray, hi: np.ndarray, ct: float, k: int, fill: float) -> np.ndarray:
    """The density rule for the points ``own`` of ``x``, on a grid around them with about ``fill`` points a cell."""
    d = x.shape[1]
    a, b = own.min(axis=0), own.max(axis=0)
    side = float(np.prod(np.maximum(b - a, 1e-300)) * fill / rows) ** (1 / d)
    pad = math.ceil((WIDEST + 1) * math.sqrt(d)) + max(MEANS) + 2
    if not (side > 0 and np.isfinite(side)) or (np.abs(np.concatenate([a, b])) > side * 2.0**30).any():
        return np.zeros(len(own), dtype=bool)
    shape = np.floor((b - a) / side).astype(np.int64) + 2 * pad + 2
    if np.prod(shape.astype(float)) > GRID_CELLS:
        return np.zeros(len(own), dtype=bool)
    start = a - (pad + 0.5) * side
    near = x[np.all((x >= start) & (x < start + shape * side), axis=1)]
    code = lambda y: tuple(np.clip(np.floor((y - start) / side).astype(np.int64), 0, shape - 1).T)
    count = np.zeros(shape, dtype=np.int32)
    np.add.at(count, code(near), 1)
    unknown = np.zeros(shape, dtype=bool)
    for j in range(d):
        edge = start[j] + side * np.arange(shape[j] + 1)
        part = (edge[:-1] - side * 1e-6 < lo[j]) | (edge[1:] + side * 1e-6 > hi[j])
        part[[0, -1]] = True
        unknown |= part.reshape([-1 if i == j else 1 for i in range(d)])
    total, hidden = _summed(count), _summed(unknown)
    mean = np.zeros(shape)
    for j in MEANS:
        here = np.maximum(k + 1 - _block(total, j, shape), 0) / k * (j * side * (1 - 1e-6))
        mean = np.maximum(mean, np.where(_block(hidden, j, shape) > 0, 0.0, here))
    mine = code(own)
    out, todo = np.zeros(len(own), dtype=bool), np.arange(len(own))
    for wide in range(WIDEST + 1):
        if not len(todo):
            break
        cells = tuple(c[todo] for c in mine)
        full = _at(total, wide, shape, cells) >= k + 1
        if full.any():
            r = (wide + 1) * side * math.sqrt(d) * (1 + 1e-6)
            poor = ((count > 0) & (mean <= 2 * r / ct)) | unknown
            far = math.ceil((wide + 1) * math.sqrt(d) + 1e-3)
            out[todo[full]] = _at(_summed(poor), far, shape, tuple(c[full] for c in cells)) == 0
            todo = todo[~full]
    return out


def _summed(grid: np.ndarray) -> np.ndarray:
    """Sums of all cells before each place, in every dimension."""
    out = np.pad(grid.astype(np.int32), [(1, 0)] * grid.ndim)
    for j in range(grid.ndim):
        np.cumsum(out, axis=j, out=out)
    return out


def _at(total: np.ndarray, wide: int, shape: np.ndarray, cells: tuple[np.ndarray, ...]) -> np.ndarray:
    """The sum of the cells up to ``wide`` around each of the given."""
    ends = [(np.maximum(c - wide, 0), np.minimum(c + wide + 1, n)) for c, n in zip(cells, shape, strict=True)]
    out = np.zeros(len(cells[0]), dtype=np.int64)
    for corner in np.ndindex(*(2,) * len(cells)):
        out += (-1) ** (len(cells) - sum(corner)) * total[tuple(e[s] for e, s in zip(ends, corner, strict=True))]
    return out


def _block(total: np.ndarray, wide: int, shape: np.ndarray) -> np.ndarray:
    """The same around every cell."""
    out = total
    for j, n in enumerate(shape.tolist()):
        at = np.arange(n)
        out = out.take(np.minimum(at + wide + 1, n), axis=j) - out.take(np.maximum(at - wide, 0), axis=j)
    return out
