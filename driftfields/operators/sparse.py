"""Sparse fields on fixed knots, in coordinates whitened by the knots' kernel.

With C_Z = L L' and V = inv(L) C_ZX, a field's statistics are sums over points:
gram = sum V V', proj = sum V y, yy and n. For amplitude a and noise s the
posterior needs only M = I + (a / s) gram, which is well conditioned.
"""

from __future__ import annotations

from dataclasses import dataclass, field

import numpy as np

from driftfields.operators.gp import DENSE, LOG2PI, KernelFactor, log_density, moments_density, safe_cholesky, unit_kernel


#: Frames up to so many points keep their features; longer ones only their sums, made from so many points at a time.
KEPT, CHUNK = 512, 4096


class Basis:
    """Knots and a grid of length-scales; V for a frame by length-scale, made once."""

    def __init__(self, knots: np.ndarray, ells: tuple[float, ...], kind: str = "rbf"):
        self.z, self.ells, self.kind = np.asarray(knots, float), tuple(ells), kind
        self._inv: dict[int, np.ndarray] = {}
        self._exact: dict[int, KernelFactor] = {}

    @property
    def m(self) -> int:
        return len(self.z)

    def inv(self, g: int) -> np.ndarray:
        """inv(L) for a length-scale."""
        if g not in self._inv:
            self._inv[g] = np.linalg.inv(safe_cholesky(unit_kernel(self.z, self.z, self.ells[g], self.kind), 1e-8))
        return self._inv[g]

    def exact(self, g: int) -> KernelFactor:
        """Features of the whole kernel, for exact fields of many points; grown by the frames they meet."""
        if g not in self._exact:
            self._exact[g] = KernelFactor(self.ells[g], self.kind)
        return self._exact[g]

    def features(self, x: np.ndarray, g: int) -> np.ndarray:
        return self.inv(g) @ unit_kernel(self.z, x, self.ells[g], self.kind)

    def mean_at_knots(self, g: int, w: np.ndarray) -> np.ndarray:
        """Field at the knots from whitened weights (m x P)."""
        return np.linalg.inv(self.inv(g)) @ w


@dataclass
class Frame:
    """A frame's points with what is derived from them once."""

    frame_id: int
    x: np.ndarray
    y: np.ndarray
    ell_id: int = 0
    amp: np.ndarray | None = None
    fresh: float = 0.0
    v: dict[int, np.ndarray] = field(default_factory=dict)
    res: dict[int, np.ndarray] = field(default_factory=dict)
    sums: dict[int, tuple[np.ndarray, np.ndarray, np.ndarray]] = field(default_factory=dict)
    exact: dict[int, tuple[np.ndarray, np.ndarray, np.ndarray]] = field(default_factory=dict)

    @property
    def n(self) -> int:
        return len(self.x)

    def features(self, basis: Basis, g: int) -> np.ndarray:
        if g not in self.v:
            self.v[g] = basis.features(self.x, g)
        return self.v[g]

    def moments(self, basis: Basis, g: int) -> tuple[np.ndarray, np.ndarray, np.ndarray]:
        """gram, proj and yy over all points; kept where they are smaller than the features."""
        if g in self.sums:
            return self.sums[g]
        gram, proj = np.zeros((basis.m, basis.m)), np.zeros((basis.m, self.y.shape[1]))
        for a in range(0, self.n, CHUNK):
            v = self.features(basis, g) if self.n <= KEPT else basis.features(self.x[a : a + CHUNK], g)
            gram += v @ v.T
            proj += v @ self.y[a : a + CHUNK]
        out = gram, proj, (self.y**2).sum(0)
        if self.n > max(KEPT, basis.m):
            self.sums[g] = out
        return out

    def exact_moments(self, basis: Basis, g: int) -> tuple[np.ndarray, np.ndarray, np.ndarray]:
        """moments under the whole kernel; made anew when the factor has grown."""
        k = basis.exact(g)
        if g not in self.exact:
            k.cover(self.x)
        if g not in self.exact or len(self.exact[g][0]) < k.rank:
            self.exact[g] = k.moments(self.x, self.y)
        return self.exact[g]

    def residual(self, basis: Basis, g: int) -> np.ndarray:
        """Unit kernel less its low-rank part."""
        if g not in self.res:
            v = self.features(basis, g)
            self.res[g] = unit_kernel(self.x, self.x, basis.ells[g], basis.kind) - v.T @ v
        return self.res[g]


class Field:
    """One field: additive statistics and the factors that emissions need."""

    def __init__(self, basis: Basis, ell_id: int, amp: np.ndarray, noise: np.ndarray):
        m, p = basis.m, len(amp)
        self.basis, self.g, self.amp, self.noise = basis, ell_id, np.asarray(amp, float), np.asarray(noise, float)
        self.gram, self.proj, self.yy, self.n, self.frames = np.zeros((m, m)), np.zeros((m, p)), np.zeros(p), 0, 0
        self._fresh = False

    def add(self, f: Frame, sign: int = 1) -> None:
        gram, proj, yy = f.moments(self.basis, self.g)
        self.gram += sign * gram
        self.proj += sign * proj
        self.yy += sign * yy
        self.n += sign * f.n
        self.frames += sign
        self._fresh = False

    def refresh(self) -> None:
        """Factors per output: inv(chol(M)), whitened mean weights."""
        if self._fresh:
            return
        m = self.basis.m
        big = np.eye(m)[None] + (self.amp / self.noise)[:, None, None] * self.gram[None]
        self.chol = safe_cholesky(big, 1e-14)
        self.linv = np.linalg.inv(self.chol)  # P, m, m
        half = np.einsum("pij,jp->pi", self.linv, self.proj)
        self.weights = ((self.amp / self.noise)[:, None] * np.einsum("pji,pj->pi", self.linv, half)).T  # m, P
        self.half = half
        self._fresh = True

    def evidence(self) -> float:
        """log density of all the field's data under the low-rank model."""
        self.refresh()
        logdet = np.log(np.diagonal(self.chol, axis1=1, axis2=2)).sum(1)
        out = -0.5 * self.n * (LOG2PI + np.log(self.noise)) - logdet - self.yy / (2 * self.noise) + self.amp / (2 * self.noise**2) * (self.half**2).sum(1)
        return float(out.sum())

    def bound(self) -> float:
        """evidence less the trace of the residual covariance over twice the noise."""
        return self.evidence() - float(((self.n - np.trace(self.gram)) * self.amp / (2 * self.noise)).sum())

    def at_knots(self) -> tuple[np.ndarray, np.ndarray]:
        """Posterior mean (m x P) and variance (m x P) of the field on the knots."""
        self.refresh()
        low = np.linalg.inv(self.basis.inv(self.g))
        mean = low @ self.weights
        half = np.einsum("pij,kj->pik", self.linv, low)
        return mean, (self.amp[:, None] * (half**2).sum(1)).T

    def predict(self, x: np.ndarray, cov: str = "diag") -> tuple[np.ndarray, np.ndarray | None]:
        """Mean (n x P) and variance (n x P, or P x n x n) of the field at x (M9)."""
        self.refresh()
        v = self.basis.features(x, self.g)
        mean = v.T @ self.weights
        if cov == "none":
            return mean, None
        w = self.linv @ v
        if cov == "diag":
            return mean, (self.amp[:, None] * (1 - (v**2).sum(0)[None] + (w**2).sum(1))).T
        c = unit_kernel(x, x, self.basis.ells[self.g], self.basis.kind) - v.T @ v
        return mean, self.amp[:, None, None] * (c[None] + np.swapaxes(w, 1, 2) @ w)


def emissions(f: Frame, fields: list[Field], kind: str = "full") -> np.ndarray:
    """log predictive density of a frame under each field (M15); exact: fields over all their data are Basis-free."""
    out = np.empty(len(fields))
    by_ell: dict[int, list[int]] = {}
    for k, fl in enumerate(fields):
        fl.refresh()
        by_ell.setdefault(fl.g, []).append(k)
    for g, ks in by_ell.items():
        if kind == "lowrank" and f.n > fields[ks[0]].basis.m:
            out[ks] = _evidence_gain(f, g, [fields[k] for k in ks])
            continue
        v = f.features(fields[ks[0]].basis, g)
        r = f.y.T[None] - np.stack([(v.T @ fields[k].weights).T for k in ks])  # K, P, n
        amp = np.stack([fields[k].amp for k in ks])
        noise = np.stack([fields[k].noise for k in ks])
        w = np.stack([fields[k].linv for k in ks]) @ v  # K, P, m, n
        if kind == "diag":
            extra = (1 - (v**2).sum(0)).clip(0)[None, None, :] + (w**2).sum(2)
            var = amp[..., None] * extra + noise[..., None]
            out[ks] = (-0.5 * (r * r / var + np.log(var) + LOG2PI)).sum((1, 2))
            continue
        cov = np.swapaxes(w, 2, 3) @ w
        if kind == "full":
            cov = cov + f.residual(fields[ks[0]].basis, g)
        elif kind != "lowrank":
            raise ValueError(f"unknown emission {kind}")
        cov = amp[..., None, None] * cov + noise[..., None, None] * np.eye(f.n)
        out[ks] = log_density(r, cov).sum(1)
    return out


def _evidence_gain(f: Frame, g: int, fields: list[Field]) -> np.ndarray:
    """The low-rank predictive density as a difference of evidences: knots x knots algebra, for frames of more points than knots."""
    gram, proj, yy = f.moments(fields[0].basis, g)
    amp, noise = np.stack([x.amp for x in fields]), np.stack([x.noise for x in fields])
    chol = safe_cholesky(np.eye(len(gram))[None, None] + (amp / noise)[..., None, None] * (np.stack([x.gram for x in fields])[:, None] + gram))
    half = np.linalg.solve(chol, (np.stack([x.proj for x in fields]) + proj).transpose(0, 2, 1)[..., None])[..., 0]
    logdet = np.log(np.diagonal(chol, axis1=-2, axis2=-1)).sum(-1) - np.stack([np.log(np.diagonal(x.chol, axis1=1, axis2=2)).sum(1) for x in fields])
    fit = (half**2).sum(-1) - np.stack([(x.half**2).sum(1) for x in fields])
    return (-0.5 * f.n * (LOG2PI + np.log(noise)) - logdet - yy / (2 * noise) + amp / (2 * noise**2) * fit).sum(1)


class ExactField:
    """A field as the exact process over all its points (B6); beyond gp.DENSE points by features of the whole kernel."""

    def __init__(self, basis: Basis, ell_id: int, amp: np.ndarray, noise: np.ndarray):
        self.basis, self.g, self.amp, self.noise = basis, ell_id, np.asarray(amp, float), np.asarray(noise, float)
        self.data: list[Frame] = []
        self._total: tuple | None = None

    @property
    def x(self) -> list[np.ndarray]:
        return [f.x for f in self.data]

    @property
    def y(self) -> list[np.ndarray]:
        return [f.y for f in self.data]

    @property
    def ids(self) -> list[int]:
        return [f.frame_id for f in self.data]

    @property
    def frames(self) -> int:
        return len(self.data)

    @property
    def n(self) -> int:
        return sum(f.n for f in self.data)

    def add(self, f: Frame, sign: int = 1) -> None:
        if sign > 0:
            self.data.append(f)
        else:
            del self.data[self.ids.index(f.frame_id)]
        self._total = None

    def moments(self) -> tuple[np.ndarray, np.ndarray, np.ndarray, float]:
        """gram, proj and yy of all points under the whole kernel, and their log density."""
        for f in self.data:
            f.exact_moments(self.basis, self.g)
        if self._total is None or len(self._total[0]) < self.basis.exact(self.g).rank:
            gram, proj, yy = (sum(q) for q in zip(*[f.exact_moments(self.basis, self.g) for f in self.data]))
            self._total = gram, proj, yy, moments_density(self.n, gram, proj, yy, self.amp, self.noise)
        return self._total

    def density(self, f: Frame) -> float:
        """log density of a frame given all the field's points."""
        ell, kind = self.basis.ells[self.g], self.basis.kind
        if self.n + f.n > DENSE:
            own = f.exact_moments(self.basis, self.g)  # first, as it may extend the factor
            if not self.data:
                return moments_density(f.n, *own, self.amp, self.noise)
            gram, proj, yy, base = self.moments()
            own = f.exact_moments(self.basis, self.g)
            return moments_density(self.n + f.n, gram + own[0], proj + own[1], yy + own[2], self.amp, self.noise) - base
        c2 = unit_kernel(f.x, f.x, ell, kind)
        if not self.data:
            return float(sum(log_density(f.y[:, j], a * c2 + s * np.eye(f.n)) for j, (a, s) in enumerate(zip(self.amp, self.noise))))
        x, y = np.concatenate(self.x), np.concatenate(self.y)
        c, k = unit_kernel(x, x, ell, kind), unit_kernel(x, f.x, ell, kind)
        total = 0.0
        for j, (a, s) in enumerate(zip(self.amp, self.noise)):
            chol = safe_cholesky(a * c + s * np.eye(len(x)))
            h, w = np.linalg.solve(chol, a * k), np.linalg.solve(chol, y[:, j])
            total += float(log_density(f.y[:, j] - h.T @ w, a * c2 - h.T @ h + s * np.eye(f.n)))
        return total

    def at_knots(self) -> tuple[np.ndarray, np.ndarray]:
        """Posterior mean (m x P) and variance (m x P) of the field on the knots."""
        k = self.basis.exact(self.g)
        k.cover(self.basis.z)
        gram, proj, _, _ = self.moments()
        v = k.features(self.basis.z)
        ratio = self.amp / self.noise
        chol = safe_cholesky(np.eye(k.rank)[None] + ratio[:, None, None] * gram[None], 1e-14)
        half = np.linalg.solve(chol, np.broadcast_to(v, (len(chol), *v.shape)))  # P, r, m
        w = np.linalg.solve(chol, proj.T[..., None])  # P, r, 1
        return (ratio[:, None] * (half * w).sum(1)).T, (self.amp[:, None] * (1 - (v**2).sum(0) + (half**2).sum(1))).T


def fit_sparse_gradient(x: np.ndarray, y: np.ndarray, m: int, steps: int = 60, lr: float = 0.05, seed: int = 0) -> dict:
    """Knots, length-scale, amplitude and noise by gradient ascent on the collapsed bound (M11); the route fixed knots replace."""
    rng = np.random.default_rng(seed)
    n, d = x.shape
    z = x[rng.choice(n, m, replace=n < m)] + 1e-3 * rng.standard_normal((m, d))
    params = np.concatenate((z.ravel(), np.log([0.2, max(y.var(), 1e-6), max(y.var() / 4, 1e-6)])))

    def bound(p: np.ndarray) -> float:
        ell, amp, noise = np.exp(p[-3:])
        b = Basis(p[:-3].reshape(m, d), (ell,))
        f = Field(b, 0, np.array([amp]), np.array([noise]))
        f.add(Frame(0, x, y[:, None]))
        return f.bound()

    value, first, second = bound(params), np.zeros_like(params), np.zeros_like(params)
    trace = [value]
    best, best_value = params.copy(), value
    for t in range(1, steps + 1):
        grad = np.empty_like(params)
        for k in range(len(params)):
            e = np.zeros_like(params)
            e[k] = 1e-5
            grad[k] = (bound(params + e) - bound(params - e)) / 2e-5
        first, second = 0.9 * first + 0.1 * grad, 0.999 * second + 0.001 * grad**2
        params = params + lr * (first / (1 - 0.9**t)) / (np.sqrt(second / (1 - 0.999**t)) + 1e-8)
        value = bound(params)
        trace.append(value)
        if value > best_value:
            best, best_value = params.copy(), value
    ell, amp, noise = np.exp(best[-3:])
    return {"knots": best[:-3].reshape(m, d), "ell": float(ell), "amp": float(amp), "noise": float(noise), "bound": best_value, "trace": trace}
