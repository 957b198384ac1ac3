"""Rules that choose a dimension from an error curve (curve[q] for q = 0..d), and the curve's
simplification under the Frechet distance."""

from __future__ import annotations

from collections import deque
from collections.abc import Callable
from dataclasses import dataclass

import numpy as np

ALPHA, BETA, EPS = 0.2, 0.3, 0.005


def s_alpha(curve: np.ndarray, alpha: float = ALPHA) -> int:
    """The smallest q >= 1 whose error is at most alpha times that of the best line."""
    return int(np.argmax(curve[1:] <= alpha * curve[1])) + 1


def _tidy(values: np.ndarray, curve: np.ndarray) -> np.ndarray:
    """Rounded to 1e-9 of the curve's scale, so that float noise doesn't break ties."""
    unit = 1e-9 * max(curve[1], 1e-300)
    return np.round(values / unit) * unit


def dim_density(curve: np.ndarray, alpha: float = ALPHA) -> int:
    """The vertex farthest below the chord from (s_alpha, its error) to (d, 0). Perpendicular and
    vertical distances to one line differ by a factor, so the vertical gap decides."""
    d, s = len(curve) - 1, s_alpha(curve, alpha)
    if s == d:
        return d
    q = np.arange(s, d + 1)
    gap = curve[s] * (d - q) / (d - s) - curve[s:]
    return int(q[np.argmax(_tidy(gap, curve))])


def dim_second_diff(curve: np.ndarray, alpha: float = ALPHA, pick: str = "max") -> int:
    """The largest (or, as printed, smallest) second difference from s_alpha on: a local measure."""
    d, s = len(curve) - 1, s_alpha(curve, alpha)
    q = np.arange(max(1, s), d)
    if not len(q):
        return d
    second = _tidy(curve[q - 1] + curve[q + 1] - 2 * curve[q], curve)
    return int(q[np.argmax(second) if pick == "max" else np.argmin(second)])


def _shortcut(x: np.ndarray, y: np.ndarray, i: int, j: int, eps: float) -> bool:
    """Whether the segment from vertex i to j is within Frechet distance eps of the curve between:
    each skipped vertex needs a stretch of the segment within eps, and one can walk them in order."""
    ax, ay, dx, dy = x[i], y[i], x[j] - x[i], y[j] - y[i]
    length = float(np.hypot(dx, dy))
    if length == 0:
        return bool(np.all(np.hypot(x[i : j + 1] - ax, y[i : j + 1] - ay) <= eps))
    walked = 0.0
    for m in range(i + 1, j):
        along = ((x[m] - ax) * dx + (y[m] - ay) * dy) / length
        off = abs((x[m] - ax) * dy - (y[m] - ay) * dx) / length
        if off > eps:
            return False
        half = float(np.sqrt(eps * eps - off * off))
        walked = max(walked, along - half, 0.0)
        if walked > min(along + half, length) + 1e-15:
            return False
    return True


def simplify_curve(x, y, eps: float) -> list[int]:
    """The fewest vertices (indices, both ends included) whose polygon is within Frechet distance eps
    of the curve; of several such choices the one with the longest steps first. eps 0 keeps every
    vertex that isn't on a straight stretch."""
    x, y = np.asarray(x, float), np.asarray(y, float)
    n = len(x)
    parent = {0: None}
    queue = deque([0])
    while queue:
        i = queue.popleft()
        if i == n - 1:
            break
        for j in range(n - 1, i, -1):
            if j not in parent and (j == i + 1 or _shortcut(x, y, i, j, eps)):
                parent[j] = i
                queue.append(j)
    out, at = [], n - 1
    while at is not None:
        out.append(at)
        at = parent[at]
    return out[::-1]


def feature_dims(curve: np.ndarray, eps: float = EPS, normalize: bool = True) -> list[int]:
    """Dimensions q in 1..d that the simplified curve keeps."""
    d = len(curve) - 1
    if d < 2:
        return list(range(1, d + 1))
    if eps == 0:
        return list(range(1, d + 1))
    q = np.arange(1, d + 1)
    scale = curve[1] if normalize and curve[1] > 0 else 1.0
    x = (q - 1) / (d - 1) if normalize else q.astype(float)
    return [i + 1 for i in simplify_curve(x, curve[1:] / scale, eps)]


def dim_rate(curve: np.ndarray, alpha: float = ALPHA, eps: float = EPS, candidates: str = "features", n: int | None = None, normalize: bool = True) -> int:
    """The largest ratio of the average drop into q to that out of q, measured to the neighbouring
    feature dimensions. A drop of 0 out of q means an exact flat where the set has over d points, and
    mere lack of points otherwise; then q is no candidate."""
    d, s = len(curve) - 1, s_alpha(curve, alpha)
    kept = feature_dims(curve, eps, normalize)
    pool = [q for q in (kept if candidates == "features" else range(1, d + 1)) if s <= q < d]
    noise = 1e-12 * max(curve[1], 1e-300)
    best, at = -1.0, None
    for q in pool:
        left = max((v for v in kept if v < q), default=0)
        right = min(v for v in kept if v > q)
        into, out = (curve[left] - curve[q]) / (q - left), (curve[q] - curve[right]) / (right - q)
        if out <= noise:
            if (n is not None and n <= d) or into <= noise:
                continue
            ratio = np.inf
        else:
            ratio = into / out
        if ratio > best * (1 + 1e-9) or at is None:
            best, at = ratio, q
    return dim_density(curve, alpha) if at is None else at


def dim_hybrid(curve: np.ndarray, alpha: float = ALPHA, eps: float = EPS, beta: float = BETA, n: int | None = None, candidates: str = "features") -> int:
    """The density rule's dimension where the rate rule's is far from it, else the rate rule's."""
    q1, q2 = dim_density(curve, alpha), dim_rate(curve, alpha, eps, candidates, n)
    return q1 if abs(q2 - q1) >= beta * q1 else q2


RULES: dict[str, Callable[..., int]] = {
    "density": lambda c, n, alpha=ALPHA, **_: dim_density(c, alpha),
    "second_diff": lambda c, n, alpha=ALPHA, pick="max", **_: dim_second_diff(c, alpha, pick),
    "rate": lambda c, n, alpha=ALPHA, eps=EPS, candidates="features", **_: dim_rate(c, alpha, eps, candidates, n),
    "rate_local": lambda c, n, alpha=ALPHA, **_: dim_rate(c, alpha, 0.0, "all", n),
    "hybrid": lambda c, n, alpha=ALPHA, eps=EPS, beta=BETA, **_: dim_hybrid(c, alpha, eps, beta, n),
    "constant": lambda c, n, q=1, **_: q,
}


@dataclass(frozen=True)
class DimRule:
    """A named rule with its parameters; call it with a curve and the number of points."""

    name: str = "hybrid"
    params: tuple[tuple[str, object], ...] = ()

    @classmethod
    def of(cls, name: str, **params) -> DimRule:
        if name not in RULES:
            raise ValueError(f"no rule {name!r}; there are {', '.join(RULES)}")
        return cls(name, tuple(sorted(params.items())))

    def __call__(self, curve: np.ndarray, n: int) -> int:
        return RULES[self.name](np.asarray(curve, float), n, **dict(self.params))
