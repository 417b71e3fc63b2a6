"""Removal of redundant fields after the forward pass (M17): numpy only."""

from __future__ import annotations

import numpy as np

from driftfields.operators.decode import viterbi_np
from driftfields.operators.forward import frame_scores, pick_kind
from driftfields.operators.ihmm import Concentrations, chain, recount
from driftfields.operators.sparse import Frame


def _runs(rows: np.ndarray) -> list[np.ndarray]:
    """Maximal runs of consecutive positions."""
    return np.split(rows, np.flatnonzero(np.diff(rows) != 1) + 1) if len(rows) else []


def _decode_gaps(rows: np.ndarray, labels: np.ndarray, ll: np.ndarray, trans: np.ndarray) -> np.ndarray:
    """States of the frames at rows, all others being fixed; runs between fixed frames are independent."""
    out = np.empty(len(rows), int)
    at, k = 0, ll.shape[1]
    for run in _runs(rows):
        a, b = run[0], run[-1]
        start = trans[labels[a - 1]] if a > 0 else np.full(k, -np.log(k))
        end = trans[:, labels[b + 1]] if b + 1 < len(labels) else None
        out[at : at + len(run)] = viterbi_np(ll[run], trans, start, end)
        at += len(run)
    return out


def refine(frames: list[Frame], labels: np.ndarray, fields: list, c: Concentrations, n0: int = 0, kind: str = "auto", keep_moves: bool = False, sweeps: int = 1) -> tuple[np.ndarray, list]:
    """Visit fields from the smallest; one that more than n0 of its frames would found again stays, others dissolve."""
    labels = labels.copy()
    fresh = np.array([f.fresh for f in frames])

    def column(field) -> np.ndarray:
        return np.array([frame_scores(f, [field], pick_kind(kind, f.n))[0] for f in frames])

    ll = np.stack([frame_scores(f, fields, pick_kind(kind, f.n)) for f in frames]) if frames else np.empty((0, 0))
    alive = list(range(len(fields)))
    for _ in range(sweeps):
        before = len(alive)
        sizes = {k: int((labels == k).sum()) for k in alive}
        for k in sorted(alive, key=lambda k: (sizes[k], k)):
            if len(alive) == 1:
                break
            others = [j for j in alive if j != k]
            small = {j: i for i, j in enumerate(others)}
            rows = np.flatnonzero(labels == k)
            if not len(rows):
                alive.remove(k)
                continue
            dense = np.array([small.get(int(s), -1) for s in labels])
            keep = dense >= 0
            # states are renumbered in order of first use by recount's caller: others keep their order
            counts, _ = recount(np.where(keep, dense, 0), c, keep)
            counts.k = len(others)
            counts.n, counts.m = _fit(counts.n, len(others)), _fit1(counts.m, len(others))
            found = _decode_gaps(rows, dense, np.column_stack((ll[:, others], fresh)), chain(counts, c, True))
            if int((found == len(others)).sum()) > n0:
                if not keep_moves:
                    continue
                moved = {int(r): others[s] for r, s in zip(rows, found) if s < len(others)}
            else:
                found = _decode_gaps(rows, dense, ll[:, others], chain(counts, c, False))
                moved = {int(r): others[s] for r, s in zip(rows, found)}
                alive.remove(k)
            for r, s in moved.items():
                labels[r] = s
                fields[s].add(frames[r])
                if k in alive:
                    fields[k].add(frames[r], -1)
            for s in set(moved.values()) | ({k} if k in alive and moved else set()):
                ll[:, s] = column(fields[s])
        if len(alive) == before:
            break
    alive = [k for k in alive if (labels == k).any()]
    number = {k: i for i, k in enumerate(alive)}
    return np.array([number[int(s)] for s in labels], int), [fields[k] for k in alive]


def _fit(a: np.ndarray, k: int) -> np.ndarray:
    out = np.zeros((k, k))
    n = min(k, len(a))
    out[:n, :n] = a[:n, :n]
    return out


def _fit1(a: np.ndarray, k: int) -> np.ndarray:
    out = np.zeros(k)
    out[: min(k, len(a))] = a[:k]
    return out
