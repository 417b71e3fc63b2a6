"""Gaussian processes on one frame: posterior, marginal likelihood, kernel search (M2-M6)."""

from __future__ import annotations

from dataclasses import dataclass, field

import numpy as np
import pandas as pd
import pyarrow as pa
from pyspark.sql import DataFrame
from pyspark.sql import functions as F

LOG2PI = float(np.log(2 * np.pi))


def unit_kernel(x: np.ndarray, z: np.ndarray, ell: float, kind: str = "rbf") -> np.ndarray:
    """Kernel of amplitude one between rows of x and z."""
    d2 = np.maximum((x**2).sum(-1)[:, None] + (z**2).sum(-1)[None, :] - 2 * x @ z.T, 0)
    if kind == "rbf":
        return np.exp(-d2 / (2 * ell * ell))
    r = np.sqrt(d2) / ell
    if kind == "matern32":
        return (1 + np.sqrt(3) * r) * np.exp(-np.sqrt(3) * r)
    if kind == "matern52":
        return (1 + np.sqrt(5) * r + 5 * r * r / 3) * np.exp(-np.sqrt(5) * r)
    raise ValueError(f"unknown kernel {kind}")


def safe_cholesky(a: np.ndarray, jitter: float = 1e-10) -> np.ndarray:
    """Cholesky factor, adding more to the diagonal until it exists."""
    scale = float(np.mean(np.diagonal(a, axis1=-2, axis2=-1)))
    eye = np.eye(a.shape[-1])
    while True:
        try:
            return np.linalg.cholesky(a + jitter * scale * eye)
        except np.linalg.LinAlgError:
            jitter *= 10
            if jitter > 1:
                raise


def log_density(r: np.ndarray, cov: np.ndarray) -> np.ndarray:
    """log N(r; 0, cov), batched over leading axes."""
    chol = safe_cholesky(cov)
    half = np.linalg.solve(chol, r[..., None])[..., 0]
    return -0.5 * (half**2).sum(-1) - np.log(np.diagonal(chol, axis1=-2, axis2=-1)).sum(-1) - 0.5 * r.shape[-1] * LOG2PI


#: Above so many points a kernel matrix is not made whole but as a product of features, exact to FACTOR_TOL per entry's root.
DENSE, FACTOR_TOL, FACTOR_CHUNK = 1024, 1e-12, 2048
#: Above so many points a fit tries such features first, and takes them where they are fewer than a third of the points.
FEW = 256


class KernelFactor:
    """Features whose products are the unit kernel: pivots are added until no point seen has a residual variance above FACTOR_TOL."""

    def __init__(self, ell: float, kind: str = "rbf"):
        self.ell, self.kind = ell, kind
        self.z, self.low = np.empty((0, 0)), np.empty((0, 0))

    @property
    def rank(self) -> int:
        return len(self.z)

    def cover(self, x: np.ndarray, most: int | None = None) -> bool:
        """False, with some points left, if that takes more than so many pivots."""
        for a in range(0, len(x), FACTOR_CHUNK):
            c = x[a : a + FACTOR_CHUNK]
            v = self.features(c)
            left = 1 - (v**2).sum(0)
            r, picks = len(v), []
            while left[p := int(left.argmax())] > FACTOR_TOL:
                if r == most:
                    self._extend(c, v[:r], picks)
                    return False
                if r == len(v):  # room for as many again
                    v = np.concatenate((v, np.empty((max(r, 32), len(c)))))
                v[r] = (unit_kernel(c[p : p + 1], c, self.ell, self.kind)[0] - v[:r, p] @ v[:r]) / np.sqrt(left[p])
                left -= v[r] ** 2
                left[p] = 0
                picks.append(p)
                r += 1
            self._extend(c, v[:r], picks)
        return True

    def _extend(self, c: np.ndarray, v: np.ndarray, picks: list[int]) -> None:
        if picks:
            r = self.rank
            low = np.zeros((len(v), len(v)))
            low[:r, :r], low[r:] = self.low, np.tril(v[:, picks].T, r)
            self.low, self.z = low, np.concatenate((self.z.reshape(r, c.shape[1]), c[picks]))

    def features(self, x: np.ndarray) -> np.ndarray:
        return np.linalg.solve(self.low, unit_kernel(self.z, x, self.ell, self.kind)) if self.rank else np.empty((0, len(x)))

    def moments(self, x: np.ndarray, y: np.ndarray) -> tuple[np.ndarray, np.ndarray, np.ndarray]:
        """gram, proj and yy of points that are covered."""
        gram, proj = np.zeros((self.rank, self.rank)), np.zeros((self.rank, y.shape[1]))
        for a in range(0, len(x), FACTOR_CHUNK):
            v = self.features(x[a : a + FACTOR_CHUNK])
            gram += v @ v.T
            proj += v @ y[a : a + FACTOR_CHUNK]
        return gram, proj, (y**2).sum(0)


class AxesFactor(KernelFactor):
    """The same for the rbf kernel in two dimensions, of products of each axis's features: no solve of many pivots. Products that together stay below FACTOR_TOL at every point are left out."""

    def __init__(self, ell: float):
        super().__init__(ell)
        self.axes, self.keep = [KernelFactor(ell), KernelFactor(ell)], np.empty(0, int)

    @property
    def rank(self) -> int:
        return len(self.keep)

    def cover(self, x: np.ndarray, most: int | None = None) -> bool:
        tops = []
        for k, c in zip(self.axes, x.T[..., None]):
            k.cover(c)
            tops.append(np.max([(k.features(c[a : a + FACTOR_CHUNK]) ** 2).max(1) for a in range(0, len(c), FACTOR_CHUNK)], axis=0))
        bound = np.outer(*tops).ravel()
        order = np.argsort(bound, kind="stable")
        self.keep = np.sort(order[np.cumsum(bound[order]) > FACTOR_TOL])
        return most is None or self.rank <= most

    def features(self, x: np.ndarray) -> np.ndarray:
        a, b = (k.features(c) for k, c in zip(self.axes, x.T[..., None]))
        i, j = np.divmod(self.keep, len(b))
        return a[i] * b[j]


def moments_density(n: int, gram: np.ndarray, proj: np.ndarray, yy: np.ndarray, amp: np.ndarray, noise: np.ndarray) -> float:
    """log density, summed over outputs, of n points with these moments under prior fields of these amplitudes."""
    amp, noise = np.asarray(amp, float), np.asarray(noise, float)
    chol = safe_cholesky(np.eye(len(gram))[None] + (amp / noise)[:, None, None] * gram[None], 1e-14)
    half = np.linalg.solve(chol, proj.T[..., None])[..., 0]
    logdet = np.log(np.diagonal(chol, axis1=1, axis2=2)).sum(1)
    return float((-0.5 * n * (LOG2PI + np.log(noise)) - logdet - yy / (2 * noise) + amp / (2 * noise**2) * (half**2).sum(1)).sum())


def log_marginal(x: np.ndarray, y: np.ndarray, ell: float, amp: np.ndarray, noise: np.ndarray, kind: str = "rbf") -> float:
    """Sum over outputs of the exact log marginal likelihood (M4); y is n x P."""
    if len(x) > DENSE:
        k = KernelFactor(ell, kind)
        k.cover(x)
        return moments_density(len(x), *k.moments(x, y), amp, noise)
    c = unit_kernel(x, x, ell, kind)
    cov = np.asarray(amp)[:, None, None] * c + np.asarray(noise)[:, None, None] * np.eye(len(x))
    return float(log_density(y.T, cov).sum())


def posterior(x: np.ndarray, y: np.ndarray, targets: np.ndarray, ell: float, amp: float, noise: float, mean: float = 0.0, kind: str = "rbf") -> tuple[np.ndarray, np.ndarray]:
    """Mean and covariance of the field at targets (M3)."""
    chol = safe_cholesky(amp * unit_kernel(x, x, ell, kind) + noise * np.eye(len(x)))
    k = amp * unit_kernel(x, targets, ell, kind)
    v = np.linalg.solve(chol, k)
    w = np.linalg.solve(chol, y - mean)
    return mean + v.T @ w, amp * unit_kernel(targets, targets, ell, kind) - v.T @ v


@dataclass(frozen=True)
class GpSearch:
    """Grid of length-scales (of the unit domain), grid of noise/amplitude ratios, refinement, and sizes."""

    ells: tuple[float, ...] = (0.08, 0.12, 0.18, 0.27, 0.4, 0.6, 0.9)
    ratios: tuple[float, ...] = field(default_factory=lambda: tuple(10 ** (k / 2) for k in range(-8, 7)))
    refine_steps: int = 6
    n_min: int = 4
    kind: str = "rbf"


def _factor(x: np.ndarray, ell: float, kind: str) -> KernelFactor | None:
    """Features of the unit kernel of all points, where they are few or the points many."""
    n = len(x)
    if n <= FEW:
        return None
    if n > DENSE and kind == "rbf" and x.shape[1] == 2 and (k := AxesFactor(ell)).cover(x, n // 3):
        return k
    k = KernelFactor(ell, kind)
    return k if k.cover(x, n // 3 if n <= DENSE else None) else None


def _spectrum(x: np.ndarray, y: np.ndarray, ell: float, kind: str) -> tuple[np.ndarray, np.ndarray, bool]:
    """Eigenvalues of the unit kernel of all points or of its features' gram, squared products of y (P x rank) with the eigenvectors; whether the former."""
    if k := _factor(x, ell, kind):
        gram, proj, _ = k.moments(x, y)
        lam, u = np.linalg.eigh(gram)
        return np.maximum(lam, 0), (proj.T @ u) ** 2, False
    lam, u = np.linalg.eigh(unit_kernel(x, x, ell, kind))
    return np.maximum(lam, 0), (y.T @ u) ** 2, True


def fit_frame(x: np.ndarray, y: np.ndarray, s: GpSearch) -> tuple[int, np.ndarray, np.ndarray, float]:
    """(index of length-scale, amplitudes, noises, log likelihood) of all points, amplitude in closed form for each ratio (M5)."""
    n, p = y.shape
    ratios = np.array(s.ratios)
    spectra, yy = [_spectrum(x, y, e, s.kind) for e in s.ells], (y**2).sum(0)

    def profile(r: np.ndarray, g: int, j: int) -> tuple[np.ndarray, np.ndarray]:
        lam, rot, whole = spectra[g]
        d = lam[None, :] + r[:, None]
        quad = (rot[j][None, :] / d).sum(1)
        # of features, the other n - rank eigenvalues are 0
        amp = np.maximum((quad if whole else (yy[j] - quad) / r) / n, 1e-12)
        return -0.5 * n * (LOG2PI + 1 + np.log(amp)) - 0.5 * (np.log(d).sum(1) + (n - d.shape[1]) * np.log(r)), amp

    score = np.stack([np.stack([profile(ratios, g, j)[0] for j in range(p)]) for g in range(len(s.ells))])  # G, P, R
    g = int(score.max(-1).sum(1).argmax())
    amps, noises, total = np.empty(p), np.empty(p), 0.0
    for j in range(p):
        k = int(score[g, j].argmax())
        lo, hi = np.log(ratios[max(k - 1, 0)]), np.log(ratios[min(k + 1, len(ratios) - 1)])
        best = np.log(ratios[k])
        for _ in range(s.refine_steps):
            grid = np.linspace(lo, hi, 7)
            v, _a = profile(np.exp(grid), g, j)
            b = int(v.argmax())
            best, step = grid[b], grid[1] - grid[0]
            lo, hi = best - step, best + step
        v, a = profile(np.exp(np.array([best])), g, j)
        amps[j], noises[j] = a[0], a[0] * np.exp(best)
        total += v[0]
    return g, amps, noises, float(total)


def unpack(flat: np.ndarray, width: int) -> np.ndarray:
    return np.asarray(flat, float).reshape(-1, width)


FIT = "block_id long, frame_id long, n long, ell_id int, amp array<double>, noise array<double>, loglik double"


def fit_frame_gps(packed: DataFrame, dims: tuple[int, int], search: GpSearch | None = None) -> DataFrame:
    """packed(block_id, frame_id, n, x, y) -> one fit a frame of all its points; frames below n_min are left to the pooled values."""
    s = search or GpSearch()
    dx, dy = dims

    def run(batches):
        for pdf in batches:
            rows = []
            for b, t, n, fx, fy in zip(pdf["block_id"], pdf["frame_id"], pdf["n"], pdf["x"], pdf["y"]):
                if n < s.n_min:
                    continue
                x, y = unpack(fx, dx), unpack(fy, dy)
                g, amp, noise, ll = fit_frame(x, y, s)
                rows.append((b, t, n, g, amp.tolist(), noise.tolist(), ll))
            yield pd.DataFrame(rows, columns=["block_id", "frame_id", "n", "ell_id", "amp", "noise", "loglik"])

    return packed.mapInPandas(run, FIT)


def pooled_noise(fits: DataFrame, dy: int) -> list[float]:
    """Mean noise over frames for each output (M6)."""
    row = fits.agg(*[F.avg(F.col("noise")[j]).alias(f"v{j}") for j in range(dy)]).first()
    return [float(row[j]) if row[j] is not None else 1.0 for j in range(dy)]


def _same_sizes(*lengths: np.ndarray, room: int = 4_000_000):
    """Rows of equal sizes together, at most so many that a matrix of squared sizes fits the room."""
    sizes = np.stack(lengths, 1)
    kinds, which = np.unique(sizes, axis=0, return_inverse=True)
    order, which = np.argsort(which.ravel(), kind="stable"), which.ravel()
    for k, rows in zip(kinds, np.split(order, np.cumsum(np.bincount(which))[:-1])):
        step = max(1, room // max(1, int(k.max()) ** 2))
        for a in range(0, len(rows), step):
            yield k, rows[a : a + step]


def _column(batch: pa.RecordBatch, name: str, width: int = 1) -> tuple[np.ndarray, np.ndarray]:
    """Values of a list column one after another, and how many rows of that width each list has."""
    c = batch.column(name)
    return c.flatten().to_numpy(zero_copy_only=False), c.value_lengths().fill_null(0).to_numpy(zero_copy_only=False) // width


def _block(values: np.ndarray, lengths: np.ndarray, rows: np.ndarray, width: int) -> np.ndarray:
    """rows x length x width of lists of one length."""
    n = int(lengths[rows[0]])
    starts = (np.cumsum(lengths) - lengths)[rows] * width
    return values[starts[:, None] + np.arange(n * width)].reshape(len(rows), n, width)


def _kernels(x: np.ndarray, z: np.ndarray, ell: float, kind: str) -> np.ndarray:
    """unit_kernel by frame: rows of x (F x n x D) against rows of z (F x t x D)."""
    if kind != "rbf":
        return np.stack([unit_kernel(a, b, ell, kind) for a, b in zip(x, z)])
    d2 = np.maximum((x**2).sum(-1)[:, :, None] + (z**2).sum(-1)[:, None, :] - 2 * x @ np.swapaxes(z, 1, 2), 0)
    return np.exp(-d2 / (2 * ell * ell))


def gp_posterior(obs: DataFrame, targets: DataFrame, ell: float, amp: float, noise: float, mean: float = 0.0, kind: str = "rbf") -> DataFrame:
    """Exact posterior at targets(frame_id, target_id, x) from obs(frame_id, obs_id, x, y); first output. Frames of one size are solved together."""
    pts = F.array_sort(F.collect_list(F.struct("obs_id", "x", F.col("y")[0].alias("y"))))
    a = obs.groupBy("frame_id").agg(pts.alias("p")).select("frame_id", F.flatten(F.transform("p", lambda q: q["x"])).alias("x"), F.transform("p", lambda q: q["y"]).alias("y"))
    b = targets.groupBy("frame_id").agg(F.collect_list(F.struct("target_id", F.col("x").alias("z"))).alias("q"))
    b = b.select("frame_id", F.transform("q", lambda q: q["target_id"]).alias("target_id"), F.flatten(F.transform("q", lambda q: q["z"])).alias("z"))

    def run(batches):
        for batch in batches:
            if not batch.num_rows:
                continue
            ids, m = _column(batch, "target_id")
            z = _column(batch, "z")[0]
            width = len(z) // len(ids)
            y, n = _column(batch, "y")
            x = _column(batch, "x")[0]
            mean_out, var_out = np.empty(len(ids)), np.empty(len(ids))
            first = np.cumsum(m) - m
            for (size, count), rows in _same_sizes(n, m):
                at = first[rows][:, None] + np.arange(count)
                zs = _block(z, m, rows, width)
                if not size:
                    mean_out[at], var_out[at] = mean, amp
                    continue
                xs, ys = _block(x, n, rows, width), _block(y, n, rows, 1)[..., 0]
                if size > DENSE:
                    for r, fx, fy, fz in zip(at, xs, ys, zs):
                        f = KernelFactor(ell, kind)
                        f.cover(fx)
                        f.cover(fz)
                        gram, proj, _ = f.moments(fx, fy[:, None] - mean)
                        v = f.features(fz)
                        chol = safe_cholesky(np.eye(f.rank) + amp / noise * gram, 1e-14)
                        half = np.linalg.solve(chol, v)
                        mean_out[r] = mean + amp / noise * half.T @ np.linalg.solve(chol, proj[:, 0])
                        var_out[r] = amp * (1 - (v**2).sum(0) + (half**2).sum(0))
                    continue
                chol = safe_cholesky(amp * _kernels(xs, xs, ell, kind) + noise * np.eye(size))
                v = np.linalg.solve(chol, amp * _kernels(xs, zs, ell, kind))
                w = np.linalg.solve(chol, (ys - mean)[..., None])
                mean_out[at] = mean + (v * w).sum(1)
                var_out[at] = amp - (v**2).sum(1)
            yield pa.RecordBatch.from_pydict({"frame_id": np.repeat(batch.column("frame_id").to_numpy(zero_copy_only=False), m), "target_id": ids, "mean": mean_out, "var": var_out})

    return b.join(a, "frame_id", "left").mapInArrow(run, "frame_id long, target_id long, mean double, var double")


def gp_log_marginal(packed: DataFrame, dims: tuple[int, int], ell: float, amp: list[float], noise: list[float], kind: str = "rbf") -> DataFrame:
    """frame_id, loglik at fixed parameters."""
    dx, dy = dims

    def run(batches):
        for batch in batches:
            x, n = _column(batch, "x", dx)
            y = _column(batch, "y", dy)[0]
            out = np.empty(batch.num_rows)
            for (size,), rows in _same_sizes(n):
                xs, ys = _block(x, n, rows, dx), _block(y, n, rows, dy)
                if size > DENSE or not size:
                    out[rows] = [log_marginal(a, b, ell, np.array(amp), np.array(noise), kind) for a, b in zip(xs, ys)]
                    continue
                c = _kernels(xs, xs, ell, kind)
                out[rows] = sum(log_density(ys[..., j], amp[j] * c + noise[j] * np.eye(size)) for j in range(dy))
            yield pa.RecordBatch.from_pydict({"frame_id": batch.column("frame_id"), "loglik": out})

    return packed.select("frame_id", "x", "y").mapInArrow(run, "frame_id long, loglik double")
