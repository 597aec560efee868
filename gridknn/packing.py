"""Page trees of the paged index: recursive cuts of the space by a sample, and buckets inside a page."""

from __future__ import annotations

from dataclasses import dataclass

import numpy as np


@dataclass(frozen=True)
class PackTree:
    """Inner nodes cut one axis at several values; leaves are numbered from the left."""

    axis: int = -1
    cuts: tuple[float, ...] = ()
    children: tuple[PackTree, ...] = ()
    leaf: int = -1

    def route(self, x: np.ndarray) -> np.ndarray:
        """Leaf of every row."""
        out = np.zeros(len(x), dtype=np.int64)
        stack = [(self, np.arange(len(x)))]
        while stack:
            node, rows = stack.pop()
            if not node.children:
                out[rows] = node.leaf
                continue
            side = np.searchsorted(np.array(node.cuts), x[rows, node.axis], side="right")
            stack += [(child, rows[side == i]) for i, child in enumerate(node.children) if (side == i).any()]
        return out


def _longest(x: np.ndarray) -> int:
    return int((x.max(0) - x.min(0)).argmax())


def build_tree(sample: np.ndarray, leaves: int, packing: str = "longest_axis") -> PackTree:
    """A tree of about ``leaves`` leaves: median cuts of the longest axis, or sort-tile cuts axis by axis in order of variance."""
    counter = iter(range(1 << 31))
    order = np.argsort(-sample.var(0), kind="stable") if len(sample) else np.zeros(1, int)

    def halve(x: np.ndarray, want: int) -> PackTree:
        if want <= 1 or len(x) < 2 or (axis := _longest(x)) < 0 or np.ptp(x[:, axis]) == 0:
            return PackTree(leaf=next(counter))
        cut = float(np.median(x[:, axis]))
        if not (x[:, axis] < cut).any():
            cut = float(x[:, axis][x[:, axis] > cut].min())
        low = x[:, axis] < cut
        return PackTree(axis, (cut,), (halve(x[low], want // 2), halve(x[~low], want - want // 2)))

    def tile(x: np.ndarray, want: int, level: int) -> PackTree:
        left = min(3, len(order)) - level
        if want <= 1 or len(x) < 2 or left <= 0:
            return PackTree(leaf=next(counter))
        slabs = max(2, round(want ** (1 / left))) if left > 1 else want
        axis = int(order[level])
        cuts = np.unique(np.quantile(x[:, axis], np.arange(1, slabs) / slabs))
        side = np.searchsorted(cuts, x[:, axis], side="right")
        return PackTree(axis, tuple(cuts.tolist()), tuple(tile(x[side == i], -(-want // slabs), level + 1) for i in range(len(cuts) + 1)))

    return halve(sample, leaves) if packing == "longest_axis" else tile(sample, leaves, 0)


def bucket_order(x: np.ndarray, size: int, packing: str = "longest_axis") -> tuple[np.ndarray, np.ndarray]:
    """Order of a page's rows by bucket of at most ``size`` rows, and the buckets' starts."""
    done: list[np.ndarray] = []
    stack = [(np.arange(len(x)), 0)]
    order = np.argsort(-x.var(0), kind="stable")
    while stack:
        rows, level = stack.pop()
        if len(rows) <= size:
            done.append(rows)
            continue
        axis = _longest(x[rows]) if packing == "longest_axis" else int(order[level % min(3, len(order))])
        rows = rows[np.argsort(x[rows, axis], kind="stable")]
        if packing == "longest_axis":
            half = -(-len(rows) // (2 * size)) * size
            stack += [(rows[half:], level + 1), (rows[:half], level + 1)]
        else:
            left = min(3, len(order)) - level % 3
            slabs = max(2, round((len(rows) / size) ** (1 / max(1, left))))
            step = -(-len(rows) // slabs)
            stack += [(rows[i : i + step], level + 1) for i in range(0, len(rows), step)][::-1]
    return np.concatenate(done), np.append(0, np.cumsum([len(x) for x in done]))
