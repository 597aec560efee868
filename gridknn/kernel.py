"""The join of one R block with one S block in memory: sub-blocks, bounds, reduced distances, candidates, counters.  No Spark here.

A block is two matrices (rows in the original space, rows rotated and scaled), ids, and sub-boxes over the latter.  The rotated space
only rejects; every survivor's distance is computed from the original rows before it is offered, and candidates are ordered by
(distance, id), so the result depends on the data alone.
"""

from __future__ import annotations

from dataclasses import dataclass

import numpy as np

from gridknn.functions.metric import Metric
from gridknn.grid import GridSpec, box_from_ends, max_gaps, min_gaps, point_box_min_dist

REL, ABS = 1e-9, 1e-12
#: Rows of S that a sub-block of R meets at once, at most, unless one sub-block has more.
BATCH_ROWS = 2048
#: Rows of neighbouring sub-blocks of R that meet a batch together where distances are matrix products, at most, unless one sub-block has more.
TILE_ROWS = 512
#: Share of the pairs from which on reduced distances go on for all pairs at once.
SPARSE = 0.05
#: The same for a tile, whose products on all axes cost less than a survivor's own distance.
SPARSE_TILE = 0.005
#: Leading axes of a tile's reduced distances: half of them, at most so many; all from the first test on where axes are fewer than ``FEW_AXES``.
LEADING, FEW_AXES = 16, 8
#: Candidates a row of a tile, or half of K if that is more, that wait at most before they are merged with the best so far.
WAITING = 2
#: Pairs up to which a tile's products take the place of those before them.
REUSED = TILE_ROWS * BATCH_ROWS
_ROOM: dict[str, np.ndarray] = {}
#: Lengths up to which products that only reject are in single precision.
SINGLE = 1e30
COUNTERS = ("n_dist", "n_drop_bound", "n_drop_exact", "n_full", "n_terms", "n_bound_block", "n_bound_sub", "n_pairs", "n_rows_sent")


@dataclass
class Block:
    ids: np.ndarray
    vec: np.ndarray
    rot: np.ndarray
    starts: np.ndarray  # first row of each sub-block, then the number of rows
    lo: np.ndarray  # sub-boxes
    hi: np.ndarray
    alpha: np.ndarray  # active dimension of each sub-box, the number of axes for min/max boxes
    _peak: float | None = None
    first: np.ndarray | None = None  # where rows stand for several ids each (:func:`distinct`): the first id of each row, then the number of ids

    @property
    def peak(self) -> float:
        """The largest coordinate (absolute) of the original rows if all are whole numbers, else infinite."""
        if self._peak is None:
            self._peak = float(np.abs(self.vec).max(initial=0)) if (np.rint(self.vec) == self.vec).all() else np.inf
        return self._peak


def merged(blocks: list[Block]) -> Block:
    """Consecutive blocks as one."""
    if len(blocks) == 1:
        return blocks[0]
    at = np.cumsum([0, *(len(b.vec) for b in blocks)])
    starts = np.concatenate([*(b.starts[:-1] + f for b, f in zip(blocks, at, strict=False)), at[-1:]])
    first = None
    if any(b.first is not None for b in blocks):
        first = np.cumsum([0, *np.concatenate([np.ones(len(b.vec), np.int64) if b.first is None else np.diff(b.first) for b in blocks])])
    return Block(
        *(np.concatenate([getattr(b, c) for b in blocks]) for c in ("ids", "vec", "rot")), starts, *(np.concatenate([getattr(b, c) for b in blocks]) for c in ("lo", "hi", "alpha")), max(b.peak for b in blocks), first
    )


def distinct(b: Block, most: int | None = None) -> Block:
    """Rows of equal coordinates as one row with all their ids, or with the ``most`` smallest; the block as it is where that would not halve its rows."""
    raw = np.ascontiguousarray(b.vec).view(np.uint64)
    mark = ((raw ^ raw >> np.uint64(29)) * (np.arange(raw.shape[1], dtype=np.uint64) * np.uint64(0x9E3779B97F4A7C16) + np.uint64(0xBF58476D1CE4E5B9))).sum(1, dtype=np.uint64)
    if 2 * len(np.unique(mark)) > len(mark):
        return b
    order = np.lexsort((b.ids, mark))
    # Rows of one mark that differ all the same part its run; nothing is taken for equal but equal rows.
    at = np.flatnonzero(np.append(True, (b.vec[order[1:]] != b.vec[order[:-1]]).any(1)))
    if 2 * len(at) > len(mark):
        return b
    lead, n = np.minimum.reduceat(order, at), np.diff(np.append(at, len(order)))
    turn = np.argsort(lead)
    lead, at, n = lead[turn], at[turn], n[turn] if most is None else np.minimum(n[turn], most)
    first = np.append(0, np.cumsum(n))
    ids = b.ids[order[np.repeat(at - first[:-1], n) + np.arange(first[-1])]]
    starts = np.searchsorted(lead, b.starts)
    # Neighbouring sub-blocks together, so that they have about as many rows as before.
    at = np.flatnonzero(np.diff(starts) > 0)[:: len(mark) // len(lead)]
    boxes = (f.reduceat(x, at) for f, x in ((np.minimum, b.lo), (np.maximum, b.hi), (np.minimum, b.alpha)))
    return Block(ids, b.vec[lead], b.rot[lead], np.append(starts[at], starts[-1]), *boxes, b.peak, first)


def sub_blocks(n: int, size: int) -> np.ndarray:
    return np.append(np.arange(0, n, max(1, size)), n)


def ends_boxes(rot: np.ndarray, starts: np.ndarray, grid: GridSpec) -> tuple[np.ndarray, np.ndarray, np.ndarray]:
    """Boxes of consecutive runs from the cells of their first and last rows."""
    cells = grid.cells(rot)
    found = [box_from_ends(cells[a], cells[b - 1], grid) for a, b in zip(starts[:-1], starts[1:], strict=True)]
    return tuple(np.array(x) for x in zip(*found, strict=True))


def mbr_boxes(rot: np.ndarray, starts: np.ndarray) -> tuple[np.ndarray, np.ndarray, np.ndarray]:
    """Tight boxes of consecutive runs."""
    return np.minimum.reduceat(rot, starts[:-1]), np.maximum.reduceat(rot, starts[:-1]), np.full(len(starts) - 1, rot.shape[1])


class Candidates:
    """The K best (distance, id) of each row of an R block; the pruning distance is the K-th, infinite until there are K."""

    def __init__(self, n: int, k: int, max_dist: float = np.inf):
        self.k, self.max_dist = k, max_dist
        self.dist = np.full((n, k), np.inf)
        self.ids = np.full((n, k), np.iinfo(np.int64).max)

    @property
    def theta(self) -> np.ndarray:
        return np.minimum(self.dist[:, -1], self.max_dist)

    def offer(self, rows: np.ndarray, dist: np.ndarray, ids: np.ndarray) -> None:
        """Candidates as parallel arrays; equal (distance, id) may come twice only as different rows of S."""
        keep = dist <= self.theta[rows]
        rows, dist, ids = rows[keep], dist[keep], ids[keep]
        if not len(rows):
            return
        if (rows[1:] < rows[:-1]).any():
            order = np.argsort(rows, kind="stable")
            rows, dist, ids = rows[order], dist[order], ids[order]
        first = np.flatnonzero(np.append(True, rows[1:] != rows[:-1]))
        touched, n = rows[first], np.diff(np.append(first, len(rows)))
        width = int(n.max())
        if len(touched) * width <= 4 * (len(touched) * self.k + len(rows)):
            self._merge(touched, n, width, first, dist, ids)
            return
        # A few rows have most candidates.
        r = np.concatenate([np.repeat(touched, self.k), rows])
        d = np.concatenate([self.dist[touched].ravel(), dist])
        i = np.concatenate([self.ids[touched].ravel(), ids])
        order = np.lexsort((i, d, r))
        r, d, i = r[order], d[order], i[order]
        first = np.searchsorted(r, touched)
        take = (first[:, None] + np.arange(self.k)).ravel()
        self.dist[touched], self.ids[touched] = d[take].reshape(-1, self.k), i[take].reshape(-1, self.k)

    def _merge(self, touched: np.ndarray, n: np.ndarray, width: int, first: np.ndarray, dist: np.ndarray, ids: np.ndarray) -> None:
        """The same with all rows side by side, each with its ``n`` new candidates; ids are compared only in rows where distances near the K-th or before are equal."""
        k = self.k
        d, i = np.full((len(touched), k + width), np.inf), np.full((len(touched), k + width), np.iinfo(np.int64).max)
        d[:, :k], i[:, :k] = self.dist[touched], self.ids[touched]
        at = np.arange(k, k + len(dist)) + np.repeat(np.arange(len(touched)) * (k + width) - first, n)
        d.ravel()[at], i.ravel()[at] = dist, ids
        order = np.argsort(d, axis=1)[:, : k + 1]
        best = np.take_along_axis(d, order, 1)
        equal = np.flatnonzero(((best[:, 1:] == best[:, :-1]) & np.isfinite(best[:, 1:])).any(1))
        if len(equal):
            order[equal] = np.lexsort((i[equal], d[equal]))[:, : k + 1]
        self.dist[touched], self.ids[touched] = best[:, :k], np.take_along_axis(i, order[:, :k], 1)


@dataclass(frozen=True)
class Rules:
    rule1: bool = True
    rule2: bool = True
    reduced: bool = True
    schedule: bool = True
    chunk: int = 8
    scale: float = 1.0  # from original to rotated coordinates
    exclude_self: bool = False
    point_rule: bool = False  # rule 1 by a point's own distance to the sub-box instead of its sub-block's


def limit(theta: np.ndarray, rules: Rules, metric: Metric) -> np.ndarray:
    """Pruning distances in the rotated space, raised beyond rounding error."""
    return metric.scaled(theta, rules.scale) * (1 + REL) + ABS


def join_blocks(r: Block, s: Block, state: Candidates, rules: Rules, metric: Metric, count: dict) -> None:
    """Join all sub-blocks of two blocks: for each of R the sub-blocks of S nearest first, in batches that double, so that pruning distances tighten early."""
    if metric.p == 2 and not rules.point_rule:
        _join_tiles(r, s, state, rules, metric, count)
        return
    gaps = metric.terms(min_gaps(r.lo[:, None], r.hi[:, None], s.lo[None], s.hi[None]))
    near = metric.total(gaps)
    count["n_bound_sub"] += near.size
    sizes, wanted = np.diff(s.starts), range(len(r.lo))
    if rules.rule2:
        # Most sub-blocks of R have nothing to gain from a far block.
        wanted = np.flatnonzero(near.min(1) <= np.maximum.reduceat(limit(state.theta, rules, metric), r.starts[:-1]))
    for i in wanted:
        rows = np.arange(r.starts[i], r.starts[i + 1])
        order = np.arange(len(s.lo))
        if rules.schedule:
            order = np.lexsort((metric.total(metric.terms(max_gaps(r.lo[i], r.hi[i], s.lo, s.hi))), near[i]))
        heads = np.concatenate([np.zeros((len(order), 1)), np.maximum.accumulate(gaps[i], -1) if metric.is_max else np.cumsum(gaps[i], -1)], -1) if rules.reduced else None
        at, step = 0, 1 if rules.rule2 or rules.rule1 else len(order)
        if step == 1 and np.isfinite(state.theta[rows]).all():
            step = max(1, BATCH_ROWS // 2 // max(1, int(sizes.max())))
        while at < len(order):
            batch = order[at : at + step]
            at, step = at + len(batch), min(2 * step, max(1, BATCH_ROWS // max(1, int(sizes.max()))))
            bound = limit(state.theta[rows], rules, metric)
            if rules.rule2:
                batch = batch[near[i, batch] <= bound.max()]
                if not len(batch):
                    if rules.schedule:
                        break
                    continue
            cols = np.concatenate([np.arange(s.starts[j], s.starts[j + 1]) for j in batch]) if len(batch) > 1 else np.arange(s.starts[batch[0]], s.starts[batch[0] + 1])
            allowed, live = None, rows
            if rules.rule1:
                least = point_box_min_dist(r.rot[rows][:, None], s.lo[batch][None], s.hi[batch][None], metric) if rules.point_rule else np.broadcast_to(near[i, batch], (len(rows), len(batch)))
                meets = bound[:, None] >= least
                some = meets.any(1)
                if not some.any():
                    continue
                live, meets = rows[some], meets[some]
                if not meets.all():
                    allowed = np.repeat(meets, sizes[batch], axis=1)
            alpha = int(min(r.alpha[i], s.alpha[batch].min())) - 1
            head = np.repeat(heads[batch, alpha], sizes[batch]) if rules.reduced else None
            _points(r, s, live, cols, alpha, head, state, rules, metric, count, allowed)


def _join_tiles(r: Block, s: Block, state: Candidates, rules: Rules, metric: Metric, count: dict) -> None:
    """The same for squared distances: neighbouring sub-blocks of R meet a batch together, each row the sub-blocks of S that its bound reaches."""
    near = np.zeros((len(r.lo), len(s.lo)))
    # On most axes behind the leading ones no box or few boxes end before others begin.
    for j in np.flatnonzero((s.lo.max(0) > r.hi.min(0)) | (r.lo.max(0) > s.hi.min(0))):
        lo, hi, s_lo, s_hi = r.lo[:, j], r.hi[:, j], s.lo[:, j], s.hi[:, j]
        of_s, of_r = np.flatnonzero((s_lo > hi.min()) | (s_hi < lo.max())), np.flatnonzero((lo > s_hi.min()) | (hi < s_lo.max()))
        gap = s_lo[of_s] - hi[of_r, None]
        np.maximum(gap, lo[of_r, None] - s_hi[of_s], out=gap)
        np.maximum(gap, 0.0, out=gap)
        gap *= gap
        if gap.size == near.size:
            near += gap
        else:
            near[np.ix_(of_r, of_s)] += gap
    count["n_bound_sub"] += near.size
    sizes, subs = np.diff(s.starts), np.diff(r.starts)
    widest, pruned = max(1, int(sizes.max())), rules.rule1 or rules.rule2
    wanted = np.ones(len(subs), bool)
    if rules.rule2:
        # Most sub-blocks of R have nothing to gain from a far block.
        wanted = near.min(1) <= np.maximum.reduceat(limit(state.theta, rules, metric), r.starts[:-1])
    # Whole numbers whose sums stay below 2^53: matrix products are exact.
    axes = r.vec.shape[1]
    whole = 4 * axes * max(r.peak, s.peak) ** 2 < 2**53
    a = 0
    while a < len(subs):
        b = a + 1
        while b < len(subs) and wanted[b] == wanted[a] and r.starts[b + 1] - r.starts[a] <= TILE_ROWS:
            b += 1
        tile, a = slice(a, b), b
        if not wanted[tile][0]:
            continue
        rows, least = np.arange(r.starts[tile.start], r.starts[b]), near[tile].min(0)
        of, starts = np.repeat(np.arange(len(subs[tile])), subs[tile]), r.starts[tile] - rows[0]
        order = np.arange(len(s.lo))
        if rules.schedule:
            order = np.lexsort((metric.total(metric.terms(max_gaps(r.lo[tile].min(0), r.hi[tile].max(0), s.lo, s.hi))), least))
        at, step, lead = 0, BATCH_ROWS if pruned else int(s.starts[-1]), axes if axes < FEW_AXES else min(LEADING, axes // 2)
        if pruned and not np.isfinite(state.theta[rows]).all():
            step = 2 * state.k
        waiting: list[tuple] = []
        while at < len(order):
            if sum(len(x[0]) for x in waiting) > max(WAITING, state.k // 2) * len(rows):
                _settle(state, waiting)
            batch = order[at : at + max(1, step // widest)]
            at, step = at + len(batch), min(2 * step, BATCH_ROWS) if pruned else step
            live, n = rows, len(rows) * int(sizes[batch].sum())
            if pruned:
                bound = limit(state.theta[rows], rules, metric)
                if rules.rule2 and rules.schedule and least[batch[0]] > bound.max():
                    break
                if not rules.rule1:
                    bound = np.maximum.reduceat(bound, starts)[of]
                meets = near[tile][:, batch][of] <= bound[:, None]
                some, met = meets.any(1), meets.any(0)
                if not met.any():
                    continue
                n = int(meets.sum(0) @ sizes[batch])
                live, batch = rows[some], batch[met]
            n_of = sizes[batch]
            cols = np.repeat(s.starts[batch] - np.cumsum(n_of) + n_of, n_of) + np.arange(n_of.sum())
            lead = _tile(r, s, live, cols, n, whole, state, rules, metric, count, lead, waiting)
        _settle(state, waiting)


def _tile(r: Block, s: Block, rows: np.ndarray, cols: np.ndarray, n: int, whole: bool, state: Candidates, rules: Rules, metric: Metric, count: dict, lead: int, waiting: list[tuple]) -> int:
    """Offer the pairs of some rows and columns that are within the rows' pruning distances, or let them wait where they are few; ``n`` of them are counted, the others are too far by their boxes.
    ``lead`` axes are tried first; returned is how many the next batch should try."""
    theta, d = state.theta[rows], r.vec.shape[1]
    finite, left = bool(np.isfinite(theta).all()), n
    count["n_dist"] += n
    hits = dist = None
    if finite:
        bound = limit(theta, rules, metric)
    if rules.reduced and finite:
        count["n_terms"] += n * lead
        if lead < d:
            near = _near(r.rot[rows], s.rot[cols], 0, lead, bound)
            open_ = int(np.count_nonzero(near))
            left = min(n, open_)
            count["n_terms"] += left * (d - lead)
            if open_ <= SPARSE_TILE * near.size:
                hits = _places(near)
            else:
                lead = d
    else:
        count["n_terms"] += n * d
    count["n_drop_bound"] += n - left
    if hits is None and finite:
        hits = _places(_near(r.rot[rows], s.rot[cols], 0, d, bound))
    if hits is None:
        dist = _products(r.vec[rows], s.vec[cols]) if whole else sums(r.vec[rows], s.vec[cols], 0, d, metric)
        if rules.exclude_self and np.isin(r.ids[rows], s.ids[cols]).any():
            dist[r.ids[rows][:, None] == s.ids[cols][None]] = np.inf
        _settle(state, waiting)
        offer_nearest(dist, rows, s, cols, state)
        full = left
    else:
        i, j = np.divmod(hits, len(cols))
        if whole and len(hits) > SPARSE * len(rows) * len(cols):
            found = _products(r.vec[rows], s.vec[cols]).ravel()[hits]
        else:
            found = metric.exact(r.vec[rows[i]], s.vec[cols[j]])
        keep = found <= theta[i]
        if rules.exclude_self:
            keep &= r.ids[rows[i]] != s.ids[cols[j]]
        i, j, found = i[keep], j[keep], found[keep]
        if len(i) > 4 * _enough(s, cols, state.k) * len(rows):
            dist = np.full((len(rows), len(cols)), np.inf)
            dist[i, j] = found
            offer_nearest(dist, rows, s, cols, state)
        elif len(i):
            waiting.append(_expanded(rows[i], found, s, cols[j]))
        full = left if not rules.reduced else min(left, len(i))
    count["n_full"] += full
    count["n_drop_exact"] += left - full
    return lead


def _places(mask: np.ndarray) -> np.ndarray:
    """Places of the few that are set in a matrix of truth values, row by row; eight of them are looked at at once."""
    flat = mask.ravel()
    n = len(flat) & ~7
    some = np.flatnonzero(flat[:n].view(np.uint64) != 0)
    of, at = np.nonzero(flat[:n].reshape(-1, 8)[some])
    return np.concatenate([8 * some[of] + at, n + np.flatnonzero(flat[n:])])


def _products(p: np.ndarray, q: np.ndarray) -> np.ndarray:
    """Squared distances of all rows of p to all of q as one matrix product; exact where all sums are whole numbers of 53 bits."""
    left, right = np.empty((len(p), p.shape[1] + 2)), np.empty((len(q), p.shape[1] + 2))
    np.multiply(p, -2.0, out=left[:, :-2])
    left[:, -2], left[:, -1] = np.einsum("ij,ij->i", p, p), 1.0
    right[:, :-2], right[:, -2], right[:, -1] = q, 1.0, np.einsum("ij,ij->i", q, q)
    return left @ right.T


def _points(r: Block, s: Block, rows: np.ndarray, cols: np.ndarray, alpha: int, head: np.ndarray, state: Candidates, rules: Rules, metric: Metric, count: dict, allowed: np.ndarray | None = None) -> None:
    """Distances of some rows to some columns, those of the pairs that ``allowed`` names if given; ``head`` bounds each column's first ``alpha`` axes."""
    if rules.exclude_self:
        other = r.ids[rows][:, None] != s.ids[cols][None]
        allowed = other if allowed is None else allowed & other
    n = len(rows) * len(cols) if allowed is None else int(allowed.sum())
    count["n_dist"] += n
    bound, d = limit(state.theta[rows], rules, metric), r.rot.shape[1]
    if not rules.reduced or not np.isfinite(bound).any():
        count["n_terms"] += n * d
        count["n_full"] += n
        _offer_all(r, s, rows, cols, state, metric, allowed)
        return
    p, q = r.rot[rows], s.rot[cols]
    # Axes from the active one on, on top of what the box bound says of the axes before it: for all pairs at once while many are
    # open, then one by one.  Terms are counted for open pairs.
    tail, b, left, keep = None, alpha, n, allowed
    while b < d and (b == alpha or left > SPARSE * len(p) * len(q)):
        if metric.p == 2:
            a, b = b, min(d, alpha + 2 * max(rules.chunk, b - alpha))
            near = _near(p, q, alpha, b, bound, head)
        else:
            a, b = b, min(d, b + rules.chunk)
            tail = sums(p, q, a, b, metric) if tail is None else metric.join(tail, sums(p, q, a, b, metric))
            near = metric.join(tail, head[None]) <= bound[:, None]
        count["n_terms"] += left * (b - a)
        keep = near if keep is None else keep & near
        left = int(np.count_nonzero(keep))
    dropped = n - left
    if metric.p == 2 and alpha and left > SPARSE * len(p) * len(q):
        # The leading axes decide: their true terms in place of the bound, still for all pairs at once.
        count["n_terms"] += left * alpha
        keep = keep & _near(p, q, 0, d, bound, np.zeros(len(q)))
        count["n_drop_exact"] += left - int(np.count_nonzero(keep))
    i, j = np.divmod(np.flatnonzero(keep), len(q))
    count["n_drop_bound"] += dropped
    tail = metric.total(metric.terms(p[i, alpha:b] - q[j, alpha:b])) if tail is None else tail[i, j]
    for a in range(b, d, rules.chunk):
        b = min(d, a + rules.chunk)
        count["n_terms"] += len(i) * (b - a)
        tail = metric.join(tail, metric.total(metric.terms(p[i, a:b] - q[j, a:b])))
        keep = metric.join(tail, head[j]) <= bound[i]
        count["n_drop_bound"] += int((~keep).sum())
        i, j, tail = i[keep], j[keep], tail[keep]
    # Now the true terms of the leading axes take the bound's place; sums are kept apart, never subtracted.
    front = np.zeros(len(i))
    for a in range(0, alpha, rules.chunk):
        b = min(alpha, a + rules.chunk)
        count["n_terms"] += len(i) * (b - a)
        front = metric.join(front, metric.total(metric.terms(p[i, a:b] - q[j, a:b])))
        keep = metric.join(tail, front) <= bound[i]
        count["n_drop_exact"] += int((~keep).sum())
        i, j, tail, front = i[keep], j[keep], tail[keep], front[keep]
    count["n_full"] += len(i)
    if len(i):
        dist = metric.exact(r.vec[rows[i]], s.vec[cols[j]])
        if len(i) > 4 * state.k * len(rows):
            whole = np.full((len(rows), len(cols)), np.inf)
            whole[i, j] = dist
            offer_nearest(whole, rows, s, cols, state)
        else:
            _offer(rows[i], dist, s, cols[j], state)


def _near(p: np.ndarray, q: np.ndarray, a: int, b: int, bound: np.ndarray, head: np.ndarray | None = None) -> np.ndarray:
    """Whether squared distances on some axes stay within ``bound`` less ``head``: lengths, bounds and heads are further axes of one matrix product about the
    middle of p, in single precision.  What rounding can put off is let pass, pair by pair (the products only reject)."""
    p, q = p[:, a:b], q[:, a:b]
    middle = p.mean(0)
    p, q = p - middle, q - middle
    long_p, long_q = np.einsum("ij,ij->i", p, p), np.einsum("ij,ij->i", q, q)
    head = 0.0 if head is None else head
    top = 4 * float(long_p.max() + long_q.max()) + float(np.max(head)) + 1  # beyond any distance
    bound = np.minimum(bound, top)
    kind, unit = (np.float32, 2.0**-24) if top < SINGLE else (np.float64, 2.0**-53)
    # At least twice what the rounding of all terms and sums can add up to, in parts of the terms' sum.
    slack = 2 * unit * (b - a + 8)
    left, right = np.empty((len(p), b - a + 2), kind), np.empty((len(q), b - a + 2), kind)
    np.multiply(p, -2.0, out=left[:, :-2], casting="same_kind")
    left[:, -2], left[:, -1] = long_p * (1 - 2 * slack) - bound * (1 + slack), 1.0
    right[:, :-2], right[:, -2], right[:, -1] = q, 1.0, long_q * (1 - 2 * slack) + head * (1 - slack)
    if len(p) * len(q) > REUSED or kind is np.float64:
        return left @ right.T <= 0
    if "sums" not in _ROOM:
        _ROOM["sums"] = np.empty(REUSED, np.float32)
    return np.matmul(left, right.T, out=_ROOM["sums"][: len(p) * len(q)].reshape(len(p), len(q))) <= 0


def sums(p: np.ndarray, q: np.ndarray, a: int, b: int, metric: Metric) -> np.ndarray:
    """Power distances on some axes, axis by axis from the left, of all rows of p to all of q."""
    out = np.zeros((len(p), len(q)))
    for k in range(a, b):
        gap = p[:, k, None] - q[None, :, k]
        if metric.p == 2:
            gap *= gap
            out += gap
        else:
            out = metric.join(out, metric.terms(gap))
    return out


def _offer_all(r: Block, s: Block, rows: np.ndarray, cols: np.ndarray, state: Candidates, metric: Metric, allowed: np.ndarray | None) -> None:
    dist = sums(r.vec[rows], s.vec[cols], 0, r.vec.shape[1], metric)
    if allowed is not None:
        dist[~allowed] = np.inf
    offer_nearest(dist, rows, s, cols, state)


def _enough(s: Block, cols: np.ndarray, k: int) -> int:
    """Any so many of some rows of S stand for K ids at least."""
    return k if s.first is None else -(-k // max(1, int((s.first[cols + 1] - s.first[cols]).min(initial=k))))


def _offer(rows: np.ndarray, dist: np.ndarray, s: Block, cols: np.ndarray, state: Candidates) -> None:
    """Offer rows of S with all ids that they stand for."""
    state.offer(*_expanded(rows, dist, s, cols))


def _expanded(rows: np.ndarray, dist: np.ndarray, s: Block, cols: np.ndarray) -> tuple[np.ndarray, np.ndarray, np.ndarray]:
    if s.first is None:
        return rows, dist, s.ids[cols]
    n = s.first[cols + 1] - s.first[cols]
    upto = np.cumsum(n)
    at = np.repeat(s.first[cols] - (upto - n), n) + np.arange(upto[-1] if len(n) else 0)
    return np.repeat(rows, n), np.repeat(dist, n), s.ids[at]


def _settle(state: Candidates, waiting: list[tuple]) -> None:
    """Offer what waits."""
    if waiting:
        state.offer(*(np.concatenate(x) for x in zip(*waiting, strict=True)))
        waiting.clear()


def offer_nearest(dist: np.ndarray, rows: np.ndarray, s: Block, cols: np.ndarray, state: Candidates) -> None:
    """Offer the entries of a matrix of distances that can be among a row's K best; equal distances all stay."""
    top, k = state.theta[rows], _enough(s, cols, state.k)
    if dist.shape[1] > k:
        top = np.minimum(top, np.partition(dist, k - 1, axis=1)[:, k - 1])
    i, j = np.nonzero((dist <= top[:, None]) & np.isfinite(dist))
    if len(i):
        _offer(rows[i], dist[i, j], s, cols[j], state)


def within(r: Block, s: Block, eps: float, rules: Rules, metric: Metric) -> tuple[np.ndarray, np.ndarray, np.ndarray]:
    """All pairs of two blocks at a power distance of at most ``eps``: row numbers in r and in s, distances."""
    near = metric.total(metric.terms(min_gaps(r.lo[:, None], r.hi[:, None], s.lo[None], s.hi[None])))
    top = float(limit(np.array([eps]), rules, metric)[0])
    out: list[tuple] = []
    for a, b in zip(*np.nonzero(near <= top), strict=True):
        i, j = np.divmod(np.arange((r.starts[a + 1] - r.starts[a]) * (s.starts[b + 1] - s.starts[b])), s.starts[b + 1] - s.starts[b])
        i, j = i + r.starts[a], j + s.starts[b]
        dist = metric.exact(r.vec[i], s.vec[j])
        keep = dist <= eps
        if rules.exclude_self:
            keep &= r.ids[i] != s.ids[j]
        out.append((i[keep], j[keep], dist[keep]))
    return tuple(np.concatenate(x) for x in zip(*out, strict=True)) if out else (np.zeros(0, int), np.zeros(0, int), np.zeros(0))
