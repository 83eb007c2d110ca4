"""Block kernels: nearest centroids of many points at once, exhaustive or guided."""

from __future__ import annotations

import numpy as np

from . import guide as G
from .metrics import METRICS, lengths

#: Two candidates of a product form within this relative distance are compared again in the direct form.
NEAR_TIE = 1e-12
#: Terms of a direct form beyond which the product form goes first.
DIRECT_TERMS = 24
#: Points of one dense product; points and centroids that are worth a slice of their own.
BLOCK, LEAST_SLICE, LEAST_PREFIX = 4096, 128, 12


def nearest(x: np.ndarray, c: np.ndarray, metric: str = "euclidean", ranked: bool = True) -> tuple[np.ndarray, np.ndarray | None]:
    """(cluster, rank value if `ranked`) of each point; of equal ones the lowest cluster."""
    if not len(x):
        return np.zeros(0, np.int64), np.zeros(0)
    form = METRICS[metric].block
    if metric not in ("euclidean", "squared_euclidean") or c.size <= DIRECT_TERMS:
        rank = form(x, c)
        best = rank.argmin(axis=1)
        return best, rank[np.arange(len(x)), best] if ranked else None
    best = np.empty(len(x), np.int64)
    norm = np.einsum("ij,ij->i", c, c)
    for at in range(0, len(x), BLOCK):
        best[at : at + BLOCK] = _nearest_product(x[at : at + BLOCK], c, norm, c)
    if not ranked:
        return best, None
    diff = x - c[best]
    rank = diff[:, 0] * diff[:, 0]
    for j in range(1, x.shape[1]):
        rank = rank + diff[:, j] * diff[:, j]
    return best, rank


def _nearest_product(x: np.ndarray, c: np.ndarray, norm: np.ndarray, exact: np.ndarray, numbers: np.ndarray | None = None) -> np.ndarray:
    """Nearest by the product form; points with a second candidate within rounding are compared in the direct form.

    c may hold centroids in any order; `numbers` are their clusters, and `exact` all centroids in cluster order.
    """
    rough = x @ (-2 * c.T)
    rough += norm
    best = rough.argmin(axis=1)
    at = np.arange(len(x))
    low = rough[at, best]
    if len(c) > 1:
        rough[at, best] = np.inf
        slack = NEAR_TIE * (np.einsum("ij,ij->i", x, x) + norm.max())
        close = np.flatnonzero(rough.min(axis=1) <= low + slack)
    else:
        close = at[:0]
    out = best if numbers is None else numbers[best]
    if len(close):
        among = np.arange(len(exact)) if numbers is None else np.sort(numbers)
        out[close] = among[METRICS["euclidean"].block(x[close], exact[among]).argmin(axis=1)]
    return out


def guided_block(x: np.ndarray, c: np.ndarray, table: G.GuideTable, anchor: np.ndarray, radius: np.ndarray, metric: str = "euclidean"):
    """(cluster, distances examined) by prefix slices.

    Sorted by anchor and radius, the points of one anchor need growing prefixes of its order,
    so a slice is one dense search over the longest prefix that a point of it needs.
    """
    k = table.gap.shape[1]
    product = metric in ("euclidean", "squared_euclidean")
    out, counts = np.empty(len(x), np.int64), np.empty(len(x), np.int64)
    order = np.argsort(anchor.astype(np.uint16), kind="stable")  # a radix sort
    sorted_x, limit = x[order], 2 * radius[order]
    norm = np.einsum("ij,ij->i", c, c)
    found, seen = np.empty(len(x), np.int64), np.empty(len(x), np.int64)
    edge = np.searchsorted(anchor[order], np.arange(len(table.gap) + 1))
    for a in np.flatnonzero(np.diff(edge)):
        lo, hi = edge[a], edge[a + 1]
        numbers, places, norms = table.order[a], c[table.order[a]], norm[table.order[a]]
        seen[lo:hi] = np.searchsorted(table.gap[a], G.widened(limit[lo:hi]), "right")
        # What rounding may have put beyond the limit is searched too, though the rule does not count it.
        need = np.searchsorted(table.gap[a], G.widened(limit[lo:hi], table.longest), "right")
        for part, n in _slices(need):
            points = sorted_x[lo:hi] if part is None else sorted_x[lo:hi][part]
            if product:
                best = np.concatenate([_nearest_product(points[i : i + BLOCK], places[:n], norms[:n], c, numbers[:n]) for i in range(0, len(points), BLOCK)])
            else:
                prefix = np.sort(numbers[:n])
                best = prefix[nearest(points, c[prefix], metric, ranked=False)[0]]
            if part is None:
                found[lo:hi] = best
            else:
                found[lo:hi][part] = best
    out[order], counts[order] = found, np.minimum(seen, k)
    return out, counts


def _slices(need: np.ndarray):
    """(points, prefix) of one anchor's points: those that need at most about half of the longest prefix apart, again and again."""
    most = int(need.max())
    left = None
    while True:
        half = most // 2
        mine = need if left is None else need[left]
        low = mine <= half
        few = int(low.sum())
        if half < LEAST_PREFIX or few < LEAST_SLICE or len(mine) - few < LEAST_SLICE:
            yield left, most
            return
        here = np.flatnonzero(~low) if left is None else left[~low]
        yield here, most
        left = np.flatnonzero(low) if left is None else left[low]
        most = int(need[left].max())


def guided_masked(x: np.ndarray, c: np.ndarray, mask: np.ndarray, metric: str = "euclidean"):
    """(cluster, distances examined) over the centroids that a mask leaves."""
    rank = np.where(mask, METRICS[metric].block(x, c), np.inf)
    return rank.argmin(axis=1), mask.sum(axis=1)


def guided_sequential(x: np.ndarray, c: np.ndarray, table: G.GuideTable, anchor: np.ndarray, radius: np.ndarray, metric: str = "euclidean"):
    """(cluster, distances examined): each candidate looked at rules out the centroids twice as far from it
    as the best so far is from the point. Points with one candidate list go through it together."""
    counts = table.counts(anchor, radius)
    out, seen = np.empty(len(x), np.int64), np.zeros(len(x), np.int64)
    lists, of = np.unique(np.stack([anchor, counts], axis=1), axis=0, return_inverse=True)
    order = np.argsort(of.ravel(), kind="stable")
    edge = np.searchsorted(of.ravel()[order], np.arange(len(lists) + 1))
    for n, (a, count) in enumerate(lists):
        rows = order[edge[n] : edge[n + 1]]
        left, points = table.order[a, :count], x[rows]
        gone = np.zeros((len(rows), count), bool)
        best, low = np.full(len(rows), -1), np.full(len(rows), np.inf)
        for at, s in enumerate(left):
            open_ = np.flatnonzero(~gone[:, at])
            if not len(open_):
                continue
            r = lengths(metric, points[open_], c[s : s + 1])[:, 0]
            seen[rows[open_]] += 1
            nearer = (r < low[open_]) | ((r == low[open_]) & (s < left[np.maximum(best[open_], 0)]))
            low[open_[nearer]], best[open_[nearer]] = r[nearer], at
            out_of_reach = table.within[s, left][None, :] > G.widened(2 * r)[:, None]
            out_of_reach[:, at] = False
            out_of_reach[np.arange(len(open_)), best[open_]] = False
            gone[open_] |= out_of_reach
        gone[np.arange(len(rows)), best] = False
        number = np.argsort(left, kind="stable")
        rank = np.where(gone[:, number], np.inf, METRICS[metric].block(points, c[left[number]]))
        out[rows] = left[number][rank.argmin(axis=1)]
    return out, seen


def sums(cluster: np.ndarray, k: int, columns: list[np.ndarray]) -> tuple[np.ndarray, np.ndarray]:
    """(counts, sums of each column) a cluster; exact, as a block's sums of grid values stay below 2**53."""
    return np.bincount(cluster, minlength=k), np.stack([np.bincount(cluster, weights=v, minlength=k) for v in columns], axis=1).astype(np.int64)
