"""Most probable paths: in one task, and by blocks as max-plus products."""

from __future__ import annotations

import numpy as np


def viterbi_np(ll: np.ndarray, trans: np.ndarray, start: np.ndarray, end: np.ndarray | None = None) -> np.ndarray:
    """Path of T x K emissions; start is added to the first frame, end to the last; ties go to the smaller state."""
    t_max, k = ll.shape
    if not t_max:
        return np.empty(0, int)
    back = np.zeros((t_max, k), int)
    d = start + ll[0]
    for t in range(1, t_max):
        s = d[:, None] + trans
        back[t] = s.argmax(0)
        d = s[back[t], np.arange(k)] + ll[t]
    if end is not None:
        d = d + end
    path = np.empty(t_max, int)
    path[-1] = int(d.argmax())
    for t in range(t_max - 1, 0, -1):
        path[t - 1] = back[t, path[t]]
    return path


def path_score(path: np.ndarray, ll: np.ndarray, trans: np.ndarray, start: np.ndarray) -> float:
    return float(start[path[0]] + ll[np.arange(len(path)), path].sum() + trans[path[:-1], path[1:]].sum())


def block_product(ll: np.ndarray, trans: np.ndarray) -> np.ndarray:
    """W[i, j]: best score of a block that is entered from i and ends in j."""
    w = trans + ll[0][None]
    for row in ll[1:]:
        w = (w[:, :, None] + trans[None]).max(1) + row[None]
    return w


def combine(products: list[np.ndarray], first: np.ndarray) -> tuple[list[np.ndarray], list[int]]:
    """Entry scores of every block but the first, and every block's last state.

    first: scores at the end of the first block; products: those of the others.
    """
    entry, d = [], first
    for w in products:
        entry.append(d)
        d = (d[:, None] + w).max(0)
    exits = [int(d.argmax())]
    for e, w in zip(reversed(entry), reversed(products)):
        exits.append(int((e + w[:, exits[-1]]).argmax()))
    return entry, exits[::-1]


def block_backtrace(ll: np.ndarray, trans: np.ndarray, entry: np.ndarray | None, start: np.ndarray, exit_state: int) -> np.ndarray:
    """Path inside a block whose last state is known."""
    first = start if entry is None else (entry[:, None] + trans).max(0)
    end = np.full(ll.shape[1], -np.inf)
    end[exit_state] = 0.0
    return viterbi_np(ll, trans, first, end)


def first_scores(ll: np.ndarray, trans: np.ndarray, start: np.ndarray) -> np.ndarray:
    """Scores at the end of the first block."""
    d = start + ll[0]
    for row in ll[1:]:
        d = (d[:, None] + trans).max(0) + row
    return d


def forward_backward(ll: np.ndarray, trans: np.ndarray, start: np.ndarray) -> tuple[np.ndarray, np.ndarray, float]:
    """State posteriors, summed pair posteriors and log evidence, in logs."""
    t_max, k = ll.shape

    def lse(a: np.ndarray, axis: int) -> np.ndarray:
        top = a.max(axis, keepdims=True)
        top = np.where(np.isfinite(top), top, 0)
        with np.errstate(divide="ignore"):
            return np.log(np.exp(a - top).sum(axis)) + np.squeeze(top, axis)

    a = np.empty((t_max, k))
    b = np.zeros((t_max, k))
    a[0] = start + ll[0]
    for t in range(1, t_max):
        a[t] = lse(a[t - 1][:, None] + trans, 0) + ll[t]
    for t in range(t_max - 2, -1, -1):
        b[t] = lse(trans + (ll[t + 1] + b[t + 1])[None], 1)
    total = float(lse(a[-1], 0))
    gamma = np.exp(a + b - total)
    pairs = np.zeros((k, k))
    for t in range(1, t_max):
        pairs += np.exp(a[t - 1][:, None] + trans + (ll[t] + b[t])[None] - total)
    return gamma, pairs, total
