"""Kernels on one block of a hypergraph (M15-M19, M30), in NumPy inside a task, and the distributed twin of the eigenvector.

A block is (edge number, vertex number, weight and size of each edge) in arrays.
"""

from __future__ import annotations

from dataclasses import dataclass, field

import numpy as np

DENSE_BELOW = 1500
TIE = 1e-9
#: Residual of an eigenvector, relative to the largest eigenvalue, at which the iteration ends.
TOLERANCE = 1e-10
#: Basis of the iteration, what is kept of it at a restart, and restarts after which a dense solve takes over.
BASIS, KEPT, RESTARTS = 300, 60, 200
#: Vertices up to which a dense solve may take over.
DENSE_MOST = 12_000


@dataclass
class Block:
    """Incidences of n vertices: edge e[i] holds vertex v[i]; w and size by edge."""

    n: int
    e: np.ndarray
    v: np.ndarray
    w: np.ndarray
    size: np.ndarray = field(default=None)  # type: ignore[assignment]

    def __post_init__(self) -> None:
        self.size = np.bincount(self.e, minlength=len(self.w))

    @property
    def degrees(self) -> np.ndarray:
        return np.bincount(self.v, weights=self.w[self.e], minlength=self.n)

    def product(self, x: np.ndarray) -> np.ndarray:
        """H W D_e^-1 H' x, without the matrix."""
        y = np.bincount(self.e, weights=x[self.v], minlength=len(self.w)) * self.w / np.maximum(self.size, 1)
        return np.bincount(self.v, weights=y[self.e], minlength=self.n)

    def restrict(self, keep: np.ndarray, mode: str = "shrink") -> Block:
        """What edges hold of ``keep`` (sorted vertex numbers), if two members remain; mode drop: only whole edges."""
        number = np.full(self.n, -1)
        number[keep] = np.arange(len(keep))
        inside = number[self.v] >= 0
        count = np.bincount(self.e[inside], minlength=len(self.w))
        good = (count >= 2) & ((count == self.size) | (mode == "shrink"))
        inside &= good[self.e]
        renumber = np.cumsum(good) - 1
        return Block(len(keep), renumber[self.e[inside]], number[self.v[inside]], self.w[good])

    def parts(self) -> np.ndarray:
        """Component of each vertex: the smallest vertex number in it."""
        up = np.arange(self.n)
        while True:
            low = np.full(len(self.w), self.n)
            np.minimum.at(low, self.e, up[self.v])
            new = up.copy()
            np.minimum.at(new, self.v, low[self.e])
            new = new[new]
            if (new == up).all():
                return up
            up = new


def laplacian(b: Block, scaling: str = "sym") -> np.ndarray:
    """Dense; sym and rw share eigenvalues, rw is given in its symmetric form."""
    a = np.zeros((b.n, b.n))
    step = max(1, 20_000_000 // max(b.n, 1))  # edges at once
    for low in range(0, len(b.w), step):
        own = (b.e >= low) & (b.e < low + step)
        h = np.zeros((b.n, min(step, len(b.w) - low)))
        h[b.v[own], b.e[own] - low] = 1
        a += (h * (b.w[low : low + step] / np.maximum(b.size[low : low + step], 1))) @ h.T
    d = b.degrees
    if scaling == "none":
        return np.diag(d) - a
    s = 1 / np.sqrt(np.maximum(d, 1e-300))
    return np.eye(b.n) - s[:, None] * a * s[None]


def _canonical(x: np.ndarray) -> np.ndarray:
    """The first component that isn't zero is positive."""
    big = np.nonzero(np.abs(x) > TIE)[0]
    return -x if len(big) and x[big[0]] < 0 else x


def fiedler(b: Block, scaling: str = "sym", method: str = "auto") -> tuple[float, np.ndarray]:
    """Second smallest eigenvalue and vector; of a repeated eigenvalue the projection of a fixed vector onto its space."""
    if b.n < 2:
        return 0.0, np.zeros(b.n)
    if method == "lanczos" or (method == "auto" and b.n > DENSE_BELOW):
        return lanczos(b, scaling)
    values, vectors = np.linalg.eigh(laplacian(b, scaling))
    same = np.abs(values - values[1]) < TIE
    same[0] = False
    x = vectors[:, 1]
    if same.sum() > 1:
        space = vectors[:, same]
        seed = np.cos(np.arange(1, b.n + 1) * 1.618)
        y = space @ (space.T @ seed)
        x = y / np.linalg.norm(y) if np.linalg.norm(y) > TIE else x
    if scaling == "rw":
        x = x / np.sqrt(np.maximum(b.degrees, 1e-300))
    return float(values[1]), _canonical(x)


def lanczos(b: Block, scaling: str = "sym", tolerance: float = TOLERANCE) -> tuple[float, np.ndarray]:
    """Lanczos with restarts on the Laplacian turned round, its known top vector taken out, until the residual is under ``tolerance``.

    The operator is I - L for sym and rw, whose top vector is D_v^1/2 1, and c I - L for none, whose top vector is 1.
    At a restart the best Ritz vectors stay, and go on from their common residual.  A
    vector that isn't there after all restarts is solved densely, or, beyond DENSE_MOST vertices, an error; never given unconverged.
    """
    d = np.sqrt(np.maximum(b.degrees, 1e-300))
    shift = 2 * float(np.max(b.degrees, initial=0)) if scaling == "none" else 1.0
    top = np.ones(b.n) if scaling == "none" else d
    top = top / np.linalg.norm(top)
    scale = max(shift, 1e-300)

    def times(x: np.ndarray) -> np.ndarray:
        z = b.product(x) - d * d * x + shift * x if scaling == "none" else b.product(x / d) / d
        return z - top * (top @ z)

    q = np.cos(np.arange(1, b.n + 1) * 1.618)
    q -= top * (top @ q)
    most = min(BASIS, b.n - 1)
    basis, image = np.zeros((most, b.n)), np.zeros((most, b.n))
    k, found = 0, None
    q /= np.linalg.norm(q)
    for _ in range(RESTARTS):
        while True:
            basis[k] = q
            image[k] = z = times(q)
            k += 1
            for _ in range(2):  # full reorthogonalisation
                z = z - basis[:k].T @ (basis[:k] @ z)
                z -= top * (top @ z)
            norm = np.linalg.norm(z)
            if norm < 1e-14 * scale or k == most:
                break
            q = z / norm
        t = basis[:k] @ image[:k].T
        values, vectors = np.linalg.eigh((t + t.T) / 2)
        x, mx = vectors[:, -1] @ basis[:k], vectors[:, -1] @ image[:k]
        if np.linalg.norm(mx - values[-1] * x) <= tolerance * scale:
            found = float(shift - values[-1]), x
            break
        if norm < 1e-14 * scale:  # all of the space the start reaches
            break
        keep = vectors[:, -min(KEPT, k - 1) :].T
        basis[: len(keep)], image[: len(keep)] = keep @ basis[:k], keep @ image[:k]
        k, q = len(keep), z / norm
    if found is None:
        if b.n > DENSE_MOST:
            raise RuntimeError(f"no second eigenvector of {b.n} vertices to a residual of {tolerance}; take partition.fiedler_distributed")
        return fiedler(b, scaling, "dense")
    value, x = found
    x = x / np.linalg.norm(x)
    if scaling == "rw":
        x = x / np.sqrt(np.maximum(b.degrees, 1e-300))
    return value, _canonical(x)


@dataclass
class Cut:
    ncut: float
    left: np.ndarray
    cut: float = 0.0


def best_cut(b: Block, x: np.ndarray, objective: str = "ncut") -> Cut | None:
    """All prefixes of the order by (x, vertex) in one pass; None if no split is valid.

    objective cut: the plain minimum cut (B11).  Splits lie between different values; if all tie, anywhere.
    """
    order = np.lexsort((np.arange(b.n), np.round(x, 9)))
    rank = np.empty(b.n, int)
    rank[order] = np.arange(b.n)
    at = np.lexsort((rank[b.v], b.e))
    first = np.concatenate(([0], np.cumsum(b.size)[:-1]))
    k = np.arange(len(at)) - first[b.e[at]] + 1
    delta = b.w[b.e[at]] * (b.size[b.e[at]] - 2 * k + 1) / b.size[b.e[at]]
    cut = np.cumsum(np.bincount(rank[b.v[at]], weights=delta, minlength=b.n))[:-1]
    vol = np.cumsum(b.degrees[order])
    left, right = vol[:-1], vol[-1] - vol[:-1]
    valid = (left > 0) & (right > 1e-12)
    gaps = np.diff(x[order]) > TIE
    if gaps.any():
        valid &= gaps
    if not valid.any():
        return None
    with np.errstate(divide="ignore", invalid="ignore"):
        ncut = np.where(valid, cut * (1 / left + 1 / np.maximum(right, 1e-300)), np.inf)
    score = np.round(np.where(valid, np.maximum(cut, 0) if objective == "cut" else ncut, np.inf), 12)
    smaller = np.minimum(np.arange(1, b.n), b.n - np.arange(1, b.n))
    lowest = np.minimum.accumulate(order)[:-1]
    best = np.lexsort((lowest, smaller, score))[0]
    return Cut(float(max(ncut[best], 0)), np.sort(order[: best + 1]), float(max(cut[best], 0)))


@dataclass
class Leaf:
    path: str
    vertices: np.ndarray
    depth: int
    lambda2: float
    ncut: float
    reason: str


@dataclass
class Counters:
    eigen: int = 0
    sweeps: int = 0
    early: int = 0


def r2(b: Block, alpha: float, *, scaling: str = "sym", restrict: str = "shrink", early_stop: bool = True, presplit: bool = True, objective: str = "ncut", tree: list | None = None, counters: Counters | None = None) -> list[Leaf]:
    """Cut in two while the best cut is under alpha; an explicit stack, no recursion.

    Disconnected blocks fall apart first at no cost (M19c).  lambda2 bounds Ncut from below, so
    at or over alpha the block is a leaf without a sweep (M19b).  ``tree`` gets
    (path, ncut, vertices) of every block that was swept or fell apart, for M34.
    """
    leaves: list[Leaf] = []
    counters = counters or Counters()
    stack = [("", np.arange(b.n), 0)]
    while stack:
        path, own, depth = stack.pop()
        sub = b.restrict(own, restrict) if len(own) < b.n or path else b
        if len(own) == 1:
            leaves.append(Leaf(path, own, depth, 0.0, 0.0, "single"))
            continue
        if presplit:
            part = sub.parts()
            roots = np.unique(part)
            if len(roots) > 1:
                if tree is not None:
                    tree.append((path, 0.0, own))
                if alpha > 0:
                    stack += [(f"{path}{i}.", own[part == r], depth + 1) for i, r in reversed(list(enumerate(roots)))]
                else:
                    leaves.append(Leaf(path, own, depth, 0.0, 0.0, "threshold"))
                continue
        value, x = fiedler(sub, scaling)
        counters.eigen += 1
        if early_stop and objective == "ncut" and value >= alpha:
            counters.early += 1
            leaves.append(Leaf(path, own, depth, value, float("nan"), "early_stop"))
            continue
        cut = best_cut(sub, x, objective)
        counters.sweeps += 1
        if cut is None:
            leaves.append(Leaf(path, own, depth, value, float("nan"), "threshold"))
            continue
        if tree is not None:
            tree.append((path, cut.ncut, own))
        if (cut.ncut if objective == "ncut" else cut.cut) < alpha:
            side = np.zeros(len(own), bool)
            side[cut.left] = True
            stack += [(path + "1.", own[~side], depth + 1), (path + "0.", own[side], depth + 1)]
        else:
            leaves.append(Leaf(path, own, depth, value, cut.ncut, "threshold"))
    return leaves


def flat_k(b: Block, k: int | None = None, rounds: int = 100) -> np.ndarray:
    """First k eigenvectors, rows to length one, k-means from the farthest points; k by the largest gap among 20 eigenvalues if not given."""
    values, vectors = np.linalg.eigh(laplacian(b))
    if k is None:
        head = values[: min(21, b.n)]
        k = int(np.argmax(np.diff(head))) + 1 if b.n > 1 else 1
    k = max(1, min(k, b.n))
    rows = vectors[:, :k]
    rows = rows / np.maximum(np.linalg.norm(rows, axis=1, keepdims=True), 1e-12)
    centres = [rows[0]]
    for _ in range(1, k):
        gap = np.min([((rows - c) ** 2).sum(axis=1) for c in centres], axis=0)
        centres.append(rows[int(np.argmax(np.round(gap, 9)))])
    c = np.array(centres)
    label = np.full(b.n, -1)
    for _ in range(rounds):
        new = np.argmin(np.round(((rows[:, None] - c[None]) ** 2).sum(axis=2), 9), axis=1)
        if (new == label).all():
            break
        label = new
        for i in range(k):
            if (label == i).any():
                c[i] = rows[label == i].mean(axis=0)
    return label
