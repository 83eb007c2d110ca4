"""Guide tables: which follower centroids an anchor assignment rules out.

If a point is r away from an anchor centroid P, and S is further from P than the follower centroid
nearest to P by more than 2r, the triangle inequality puts the nearest one closer to the point.
So per anchor centroid the gaps dist(P, S) - min dist(P, .) are enough, sorted.
"""

from __future__ import annotations

from dataclasses import dataclass

import numpy as np

from .metrics import lengths, require_metric

#: Rounding must never discard the winner.
SLACK = 2.0**-40
#: What rounding adds to a length at most, as a share of it. A gap has it from lengths that may be far above the limit.
ROUNDING = 2.0**-44


def widened(limit: np.ndarray, longest: float | np.ndarray = 0.0) -> np.ndarray:
    """The limit with room for its own rounding and for that of the lengths, up to `longest`, whose difference it bounds."""
    return limit * (1 + SLACK) + SLACK + longest * ROUNDING


@dataclass(frozen=True)
class GuideTable:
    """order[i]: follower centroids by growing gap to anchor centroid i; gap[i]: those gaps, the first 0."""

    order: np.ndarray
    gap: np.ndarray
    across: np.ndarray
    within: np.ndarray

    def counts(self, anchor: np.ndarray, radius: np.ndarray) -> np.ndarray:
        """Survivors of each point: the prefix of its anchor's order within the limit."""
        limit = widened(2 * radius, self.longest)
        out = np.empty(len(anchor), np.int64)
        for i in np.unique(anchor):
            here = anchor == i
            out[here] = np.searchsorted(self.gap[i], limit[here], "right")
        return out

    @property
    def longest(self) -> float:
        return float(self.across.max(initial=0.0))

    @property
    def by_centroid(self) -> np.ndarray:
        """The gap of each follower centroid, in the follower's own numbering."""
        out = np.empty_like(self.gap)
        np.put_along_axis(out, self.order, self.gap, axis=1)
        return out


def build(anchors: np.ndarray, followers: np.ndarray, metric: str = "euclidean") -> GuideTable:
    require_metric(metric)
    across = lengths(metric, anchors, followers)
    gap = across - across.min(axis=1, keepdims=True, initial=np.inf)  # without points there are no centroids
    order = np.argsort(gap, axis=1, kind="stable")
    return GuideTable(order, np.take_along_axis(gap, order, axis=1), across, lengths(metric, followers, followers))


@dataclass(frozen=True)
class PairGuide:
    """Per anchor centroid: differences of follower pairs, falling, and the set that is out from each on."""

    differences: list[np.ndarray]
    out: list[list[int]]

    def survivors(self, anchor: int, radius: float, k: int) -> set[int]:
        falling, sets = self.differences[anchor], self.out[anchor]
        above = int(np.searchsorted(-falling, -widened(np.array(2 * radius)), "left"))
        gone = sets[above - 1] if above else 0
        return {s for s in range(k) if not gone >> s & 1}


def build_pairs(anchors: np.ndarray, followers: np.ndarray, metric: str = "euclidean") -> PairGuide:
    """The form with one threshold a pair of follower centroids; for tests and ablation."""
    require_metric(metric)
    k = len(followers)
    if k > 512:
        raise ValueError("pair thresholds grow with the square of k; use build()")
    across = lengths(metric, anchors, followers)
    differences, out = [], []
    for row in across:
        pairs = sorted(((row[far] - row[near], far) for near in range(k) for far in range(k) if row[far] > row[near]), reverse=True)
        gone, sets = 0, []
        for _, far in pairs:
            gone |= 1 << far
            sets.append(gone)
        differences.append(np.array([d for d, _ in pairs]))
        out.append(sets)
    return PairGuide(differences, out)


def surviving(kind: str, tables: dict[str, GuideTable], name: str, radii: np.ndarray, anchor: np.ndarray) -> np.ndarray:
    """Mask (points, follower centroids). radii: lengths of each point to every anchor centroid.

    kind: "nearest" uses the anchor's own centroid, "all" every anchor centroid, "bounds" compares
    lower bounds with the best upper bound over all anchor centroids.
    """
    table = tables[name]
    at = np.arange(len(anchor))
    if kind == "nearest":
        return table.by_centroid[anchor] <= widened(2 * radii[at, anchor], table.longest)[:, None]
    if kind == "all":
        gaps, out = table.by_centroid, np.ones((len(anchor), table.gap.shape[1]), bool)
        for i in range(radii.shape[1]):
            out &= gaps[i][None, :] <= widened(2 * radii[:, i], table.longest)[:, None]
        return out
    if kind == "bounds":
        low = np.zeros((len(anchor), table.across.shape[1]))
        best = np.full(len(anchor), np.inf)
        for i in range(radii.shape[1]):
            low = np.maximum(low, np.abs(table.across[i][None, :] - radii[:, i, None]))
            best = np.minimum(best, table.across[i].min() + radii[:, i])
        return low <= widened(best, table.longest + radii.max(axis=1))[:, None]
    raise ValueError(f"unknown guide {kind}")
