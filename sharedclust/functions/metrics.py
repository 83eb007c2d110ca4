"""Distances, as Spark expressions and over NumPy blocks.

`rank` values order like the distance and are what assignments compare, added up from
the first attribute to the last in every engine, so that the last bit agrees; `length`
turns them into true lengths, which guides need.
"""

from __future__ import annotations

from collections.abc import Callable, Sequence
from dataclasses import dataclass
from functools import reduce

import numpy as np
from pyspark.sql import Column
from pyspark.sql import functions as F


@dataclass(frozen=True)
class Metric:
    is_metric: bool
    column: Callable[[Sequence[Column], Sequence[float]], Column]
    block: Callable[[np.ndarray, np.ndarray], np.ndarray]
    length: Callable[[np.ndarray], np.ndarray]
    sql: Callable[[Sequence[str], Sequence[str]], str]


def _sum(parts):
    return reduce(lambda a, b: a + b, parts)


def _over(step, join):
    """A block function that goes through the attributes one by one."""

    def block(x: np.ndarray, c: np.ndarray) -> np.ndarray:
        out = step(x[:, 0, None] - c[None, :, 0])
        for j in range(1, x.shape[1]):
            out = join(out, step(x[:, j, None] - c[None, :, j]))
        return out

    return block


def _square(x: np.ndarray) -> np.ndarray:
    return x * x


def _euclidean_column(x, c):
    return _sum([(a - F.lit(float(b))) * (a - F.lit(float(b))) for a, b in zip(x, c, strict=True)])


def _plus_sql(form):
    return lambda x, c: " + ".join(form.format(a=a, b=b) for a, b in zip(x, c, strict=True))


def _angle_block(x, c):
    dot = x[:, 0, None] * c[None, :, 0]
    for j in range(1, x.shape[1]):
        dot = dot + x[:, j, None] * c[None, :, j]
    norm = np.sqrt(_row_squares(x))[:, None] * np.sqrt(_row_squares(c))[None, :]
    return -np.divide(dot, norm, out=np.zeros_like(dot), where=norm > 0)


def _row_squares(x):
    out = x[:, 0] * x[:, 0]
    for j in range(1, x.shape[1]):
        out = out + x[:, j] * x[:, j]
    return out


def _angle_column(x, c):
    dot = _sum([a * F.lit(float(b)) for a, b in zip(x, c, strict=True)])
    norm = F.sqrt(_sum([a * a for a in x])) * F.sqrt(_sum([F.lit(float(b)) * F.lit(float(b)) for b in c]))
    return F.when(norm > 0, -(dot / norm)).otherwise(F.lit(0.0))


def _angle_sql(x, c):
    dot = " + ".join(f"{a} * {b}" for a, b in zip(x, c, strict=True))
    norm = f"sqrt({' + '.join(f'{a} * {a}' for a in x)}) * sqrt({' + '.join(f'{b} * {b}' for b in c)})"
    return f"CASE WHEN {norm} > 0 THEN -(({dot}) / ({norm})) ELSE 0.0 END"


_EUCLIDEAN = dict(column=_euclidean_column, block=_over(_square, np.add), sql=_plus_sql("({a} - {b}) * ({a} - {b})"))
_ANGLE = dict(column=_angle_column, block=_angle_block, sql=_angle_sql)

METRICS: dict[str, Metric] = {
    "euclidean": Metric(True, length=np.sqrt, **_EUCLIDEAN),
    "squared_euclidean": Metric(False, length=lambda r: r, **_EUCLIDEAN),
    "manhattan": Metric(
        True,
        lambda x, c: _sum([F.abs(a - F.lit(float(b))) for a, b in zip(x, c, strict=True)]),
        _over(np.abs, np.add),
        lambda r: r,
        _plus_sql("abs({a} - {b})"),
    ),
    "chebyshev": Metric(
        True,
        lambda x, c: reduce(F.greatest, [F.abs(a - F.lit(float(b))) for a, b in zip(x, c, strict=True)]),
        _over(np.abs, np.maximum),
        lambda r: r,
        lambda x, c: f"greatest({', '.join(f'abs({a} - {b})' for a, b in zip(x, c, strict=True))})",
    ),
    "angular": Metric(True, length=lambda r: np.arccos(np.clip(-r, -1, 1)), **_ANGLE),
    "cosine": Metric(False, length=lambda r: 1 + r, **_ANGLE),
}


def minkowski(p: float) -> Metric:
    """The metric of order p (at least 1); register it in METRICS under a name to use it in tasks."""
    if p < 1:
        raise ValueError("orders below 1 break the triangle inequality")
    return Metric(
        True,
        lambda x, c: _sum([F.pow(F.abs(a - F.lit(float(b))), F.lit(p)) for a, b in zip(x, c, strict=True)]),
        _over(lambda d: np.abs(d) ** p, np.add),
        lambda r: r ** (1 / p),
        _plus_sql(f"pow(abs({{a}} - {{b}}), {p})"),
    )


def require_metric(name: str) -> Metric:
    metric = METRICS[name]
    if not metric.is_metric:
        raise ValueError(f"{name} breaks the triangle inequality, so it cannot guide; use its metric form or exhaustive search")
    return metric


def lengths(name: str, x: np.ndarray, c: np.ndarray) -> np.ndarray:
    metric = METRICS[name]
    return metric.length(metric.block(np.asarray(x, float), np.asarray(c, float)))
