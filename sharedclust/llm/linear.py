"""A hashed linear model: sparse presence features, logistic loss on soft labels, trained on a bounded sample."""

from __future__ import annotations

from dataclasses import dataclass

import numpy as np

#: Buckets of the hashed features (a power of two). A bucket has a weight if it occurs in so many documents
#: and the labels of those are so many standard deviations from the mean label.
BUCKETS, LEAST_DOCS, LEAST_DEVIATION = 1 << 18, 5, 4.0


@dataclass
class Rows:
    """Sparse rows: bucket numbers of all rows one after another, and where each row starts."""

    buckets: np.ndarray
    starts: np.ndarray

    @classmethod
    def of(cls, parts: list[bytes]) -> Rows:
        split = [np.frombuffer(p, np.int32) for p in parts]
        starts = np.concatenate(([0], np.cumsum([len(x) for x in split]))).astype(np.int64)
        return cls(np.concatenate(split) if split else np.zeros(0, np.int32), starts)

    @property
    def owner(self) -> np.ndarray:
        return np.repeat(np.arange(len(self.starts) - 1), np.diff(self.starts))

    def among(self, allowed: np.ndarray) -> Rows:
        """The same rows with the allowed buckets alone."""
        kept = allowed[self.buckets]
        return Rows(self.buckets[kept], np.concatenate(([0], np.cumsum(kept)))[self.starts])

    def score(self, weights: np.ndarray) -> np.ndarray:
        total = np.concatenate(([0.0], np.cumsum(weights[self.buckets], dtype=np.float64)))
        return total[self.starts[1:]] - total[self.starts[:-1]]


def sigmoid(x: np.ndarray) -> np.ndarray:
    return 1 / (1 + np.exp(-np.clip(x, -40, 40)))


def fit(rows: Rows, label: np.ndarray, pairs: tuple[Rows, Rows] | None = None, pair_weight: float = 0.0, steps: int = 200, rate: float = 0.3, decay: float = 2e-4):
    """(weights, bias) by full-batch adaptive gradients.

    pairs: rows and their counterfactual twins; the mean squared difference of their
    scores, times `pair_weight`, is added to the loss.
    """
    weights, bias = np.zeros(BUCKETS), 0.0
    n = len(label)
    if not n:
        return weights, bias
    mean = float(np.clip(label.mean(), 1e-3, 1 - 1e-3))
    bias = float(np.log(mean / (1 - mean)))
    owner, seen, bias_seen = rows.owner, np.full(BUCKETS, 1e-8), 1e-8
    held = np.bincount(rows.buckets, minlength=BUCKETS)
    excess = np.bincount(rows.buckets, weights=label[owner] - mean, minlength=BUCKETS)
    allowed = (held >= LEAST_DOCS) & (np.abs(excess) >= LEAST_DEVIATION * np.sqrt(np.maximum(held, 1) * mean * (1 - mean)))
    rows = rows.among(allowed)
    owner = rows.owner
    pairs = tuple(p.among(allowed) for p in pairs) if pairs else None
    twins = [(p, p.owner) for p in pairs] if pairs and len(pairs[0].starts) > 1 else []
    for _ in range(steps):
        off = (sigmoid(rows.score(weights) + bias) - label) / n
        slope = np.bincount(rows.buckets, weights=off[owner], minlength=BUCKETS) + decay * weights
        if twins:
            apart = 2 * pair_weight * (twins[0][0].score(weights) - twins[1][0].score(weights)) / (len(twins[0][0].starts) - 1)
            for (part, of), sign in zip(twins, (1, -1), strict=True):
                slope += sign * np.bincount(part.buckets, weights=apart[of], minlength=BUCKETS)
        slope *= allowed
        seen += slope * slope
        weights -= rate * slope / np.sqrt(seen)
        bias_slope = off.sum()
        bias_seen += bias_slope**2
        bias -= rate * bias_slope / np.sqrt(bias_seen) / 4
    return weights, bias
