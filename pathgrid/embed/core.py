"""NumPy solvers for one building; the packed operators run them inside Arrow groups.

``edges`` hold both directions: i, j, n, sx, sy (sum of measured p_i - p_j) and slen (sum of lengths).
"""

from __future__ import annotations

import math
from dataclasses import dataclass, field

import numpy as np


@dataclass
class Network:
    nodes: np.ndarray
    i: np.ndarray
    j: np.ndarray
    n: np.ndarray
    s: np.ndarray
    sxx: np.ndarray
    slen: np.ndarray
    degree: np.ndarray = field(init=False)
    measured: float = field(init=False)

    def __post_init__(self) -> None:
        self.degree = np.bincount(self.i, self.n, len(self.nodes))
        self.measured = max(1.0, float(self.n.sum() / 2))

    def gather(self, v: np.ndarray) -> np.ndarray:
        """Sum of edge vectors at their first node."""
        out = np.empty((len(self.nodes), 2))
        for k in range(2):
            out[:, k] = np.bincount(self.i, v[:, k], len(self.nodes))
        return out

    def residual(self, p: np.ndarray) -> np.ndarray:
        out = p.take(self.i, 0)
        out -= p.take(self.j, 0)
        out *= self.n[:, None]
        return np.subtract(self.s, out, out)

    def mean_energy(self, p: np.ndarray) -> float:
        return self.energy_of(self.residual(p))

    def energy_of(self, residual: np.ndarray) -> float:
        return float((residual**2).sum() / self.measured)


def network(src, dst, n, sx, sy, sxx=None, slen=None) -> Network:
    src, dst = np.asarray(src), np.asarray(dst)
    nodes, at = np.unique(np.concatenate([src, dst]), return_inverse=True)
    m = len(src)
    s = np.stack([np.asarray(sx, float), np.asarray(sy, float)], 1)
    return Network(nodes, at[:m], at[m:], np.asarray(n, float), s, np.zeros(m) if sxx is None else np.asarray(sxx, float), np.hypot(s[:, 0], s[:, 1]) if slen is None else np.asarray(slen, float))


def spread_start(nodes: np.ndarray, seed: int = 1, side: float = 100.0) -> np.ndarray:
    """Positions over a square from a hash of the node and the seed; no random state."""
    h = (nodes.astype(np.uint64) + np.uint64(seed * 1_000_003)) * np.uint64(0x9E3779B97F4A7C15)
    h ^= h >> np.uint64(29)
    h = h * np.uint64(0xBF58476D1CE4E5B9)
    h ^= h >> np.uint64(32)
    return np.stack([(h >> np.uint64(40)).astype(float), ((h >> np.uint64(8)) & np.uint64(0xFFFFFF)).astype(float)], 1) / (1 << 24) * side


@dataclass
class Result:
    p: np.ndarray
    iterations: int
    converged: bool
    energies: list[float]
    snapshots: dict[int, np.ndarray]


def vector_spring(g: Network, p: np.ndarray, damping: float = 0.5, tol: float = 1e-6, max_iter: int = 20_000, step: str = "mean", sweep: str = "together", snapshots: tuple[int, ...] = ()) -> Result:
    """Moves every node along the mean (or sum) of its residual vectors until the normalised energy settles.

    The stop also asks that no node still moves: a two-sided graph without damping flips for ever at constant
    energy. ``sweep="sequential"`` moves node after node.
    """
    p, last, kept, trace = p.astype(float).copy(), np.inf, {}, []
    divide = np.maximum(g.degree, 1e-12)[:, None] if step == "mean" else 1.0
    by_node = np.split(np.argsort(g.i, kind="stable"), np.cumsum(np.bincount(g.i, minlength=len(g.nodes)))[:-1]) if sweep == "sequential" else None
    residual = g.residual(p)
    for it in range(1, max_iter + 1):
        if by_node is None:
            move = damping * g.gather(residual) / divide
            p += move
            moved = float(np.abs(move).max(initial=0))
        else:
            moved = 0.0
            for v, own in enumerate(by_node):
                if len(own):
                    r = (g.s[own] - g.n[own, None] * (p[v] - p[g.j[own]])).sum(0) / (g.degree[v] if step == "mean" else 1.0)
                    p[v] += damping * r
                    moved = max(moved, float(np.abs(damping * r).max()))
        if it in snapshots:
            kept[it] = p.copy()
        residual = g.residual(p)  # of the energy and of the next step
        e = g.energy_of(residual)
        trace.append(e)
        if not math.isfinite(e) or moved > 1e9:
            return Result(p, it, False, trace, kept)
        if abs(last - e) < tol and moved < max(1e-3, tol * 1e3):
            return Result(p, it, True, trace, kept)
        last = e
    return Result(p, max_iter, False, trace, kept)


def _scalar_force(g: Network, p: np.ndarray) -> tuple[np.ndarray, float]:
    d = p[g.i] - p[g.j]
    length = np.hypot(d[:, 0], d[:, 1])
    same = length < 1e-12
    if same.any():  # coinciding nodes are pushed apart in a fixed direction
        angle = (g.i[same] * 2.399963 + g.j[same] * 1.2345) % (2 * np.pi)
        sign = np.where(g.i[same] < g.j[same], 1.0, -1.0)
        d[same] = np.stack([np.cos(angle), np.sin(angle)], 1) * 1e-6 * sign[:, None]
        length = np.hypot(d[:, 0], d[:, 1])
    stretch = g.slen - g.n * length
    return g.gather(stretch[:, None] * d / length[:, None]), float((stretch**2).sum() / max(1.0, g.n.sum() / 2))


def scalar_spring(g: Network, p: np.ndarray, delta: float = 0.25, tol: float = 1e-6, max_iter: int = 20_000, adaptive: bool = False, snapshots: tuple[int, ...] = ()) -> Result:
    """Baseline: springs of measured length along the current line between two nodes."""
    p, last, kept, trace = p.astype(float).copy(), np.inf, {}, []
    error = np.ones(len(g.nodes))
    for it in range(1, max_iter + 1):
        force, e = _scalar_force(g, p)
        step = delta
        if adaptive:
            d = np.hypot(*(p[g.i] - p[g.j]).T)
            relative = np.abs(g.n * d - g.slen) / np.maximum(g.slen, 1e-9)
            error = 0.75 * error + 0.25 * np.bincount(g.i, relative, len(g.nodes)) / np.maximum(np.bincount(g.i, minlength=len(g.nodes)), 1)
            step = delta * np.clip(error, 0.05, 1)[:, None]
        p += step * force / np.maximum(g.degree, 1e-12)[:, None]
        if it in snapshots:
            kept[it] = p.copy()
        trace.append(e)
        if abs(last - e) < tol:
            return Result(p, it, True, trace, kept)
        last = e
    return Result(p, max_iter, False, trace, kept)


def hops_from(g: Network, start: int) -> np.ndarray:
    """Hop counts; unreachable nodes get the number of nodes."""
    hop = np.full(len(g.nodes), len(g.nodes))
    hop[start], level, front = 0, 0, np.zeros(len(g.nodes), bool)
    front[start] = True
    while front.any():
        level += 1
        reach = np.zeros(len(g.nodes), bool)
        reach[g.j[front[g.i]]] = True
        front = reach & (hop == len(g.nodes))
        hop[front] = level
    return hop


def references(g: Network) -> list[int]:
    """Four far-apart reference nodes and a central one (ties: most equal distances, then lowest id)."""
    h0 = hops_from(g, 0)
    n = len(g.nodes)
    far = lambda h: int(np.where(h < n, h, -1).argmax())
    one = far(h0)
    h1 = hops_from(g, one)
    two = far(h1)
    h2 = hops_from(g, two)
    key = lambda *cols: int(np.lexsort((np.arange(n), *cols[::-1]))[0])
    three = key(np.abs(h1 - h2), -(h1 + h2))
    h3 = hops_from(g, three)
    four = key(np.abs(h1 - h2), -h3)
    h4 = hops_from(g, four)
    five = key(np.abs(h1 - h2) + np.abs(h3 - h4), h1 + h2 + h3 + h4)
    return [one, two, three, four, five]


def polar_start(g: Network) -> np.ndarray:
    """Start of the anchor-free baseline: radius from the hops to the centre, angle from hop differences."""
    h = [hops_from(g, r) for r in references(g)]
    mean = float(g.slen.sum() / max(g.n.sum(), 1))
    angle = np.arctan2(h[0] - h[1], h[2] - h[3])
    return np.stack([h[4] * mean * np.cos(angle), h[4] * mean * np.sin(angle)], 1)


def anchor_free(g: Network, tol: float = 1e-6, max_iter: int = 20_000, phase: str = "both", start: np.ndarray | None = None, snapshots: tuple[int, ...] = ()) -> Result:
    """Baseline: polar start, then mass-spring steps that only count if they lower the energy."""
    p = polar_start(g) if phase != "second" or start is None else start.astype(float).copy()
    if phase == "first":
        return Result(p, 0, True, [], {})
    kept, trace = {}, []
    pairs = np.maximum(np.bincount(g.i, minlength=len(g.nodes)), 1)
    force, e = _scalar_force(g, p)
    scale = 1.0
    for it in range(1, max_iter + 1):
        trial = p + scale * force / (2 * pairs * np.maximum(g.degree / pairs, 1))[:, None]
        new_force, new_e = _scalar_force(g, trial)
        if new_e <= e:
            gain, p, force, e, scale = e - new_e, trial, new_force, new_e, min(1.0, scale * 1.5)
        else:
            gain, scale = np.inf, scale / 2
        trace.append(e)
        if it in snapshots:
            kept[it] = p.copy()
        if gain < tol or scale < 1e-9:
            return Result(p, it, True, trace, kept)
    return Result(p, max_iter, False, trace, kept)


def exact_layout(g: Network) -> np.ndarray:
    """Minimum-norm least squares: the fixed point of the vector springs."""
    n = len(g.nodes)
    lap = np.zeros((n, n))
    np.add.at(lap, (g.i, g.j), -g.n)
    lap[np.arange(n), np.arange(n)] += g.degree
    return np.linalg.lstsq(lap, g.gather(g.s), rcond=None)[0]


def global_energy_ratio(p: np.ndarray, truth: np.ndarray, mode: str = "scalar") -> float:
    """Root mean square over node pairs of the relative error of their distance (or difference vector)."""
    a, b = np.triu_indices(len(p), 1)
    dq, dp = p[a] - p[b], truth[a] - truth[b]
    true = np.hypot(*dp.T)
    ok = true > 0
    err = np.abs(np.hypot(*dq.T) - true) if mode == "scalar" else np.hypot(*(dq - dp).T)
    return float(np.sqrt(np.mean((err[ok] / true[ok]) ** 2))) if ok.any() else 0.0
