"""Dense kernels of a hidden Markov model: rows 0..T-1 are tags, row T begins, column T ends."""

from __future__ import annotations

import numpy as np


def log0(x: np.ndarray) -> np.ndarray:
    """Logarithm with a large negative number for zero, so that 0 log 0 is 0."""
    return np.log(np.maximum(x, 1e-300))


def softmax(x: np.ndarray, allowed: np.ndarray) -> np.ndarray:
    """Row-wise exponential weights over the allowed places."""
    x = np.where(allowed, x, -np.inf)
    x = np.exp(x - x.max(axis=1, keepdims=True))
    return x / x.sum(axis=1, keepdims=True)


def project_simplex(x: np.ndarray, allowed: np.ndarray) -> np.ndarray:
    """Nearest point, row by row, of the simplex over the allowed places."""
    y = np.where(allowed, x, -1e18)
    u = -np.sort(-y, axis=1)
    room = (np.cumsum(u, axis=1) - 1) / np.arange(1, x.shape[1] + 1)
    last = (u > room).sum(axis=1) - 1
    return np.maximum(y - room[np.arange(len(x)), last][:, None], 0)


def forward_backward(trans: np.ndarray, emis: np.ndarray, words: np.ndarray, weight: np.ndarray, hard: bool = False):
    """Log-likelihoods, transition counts and per-position posteriors of equally long sentences.

    ``words``: sentences x positions; ``emis``: tags x words.  Scaled recursions; with
    ``hard`` the best path takes all the mass.
    """
    n, length = words.shape
    t = emis.shape[0]
    counts = np.zeros((t + 1, t + 1))
    e = emis[:, words].transpose(1, 2, 0)
    if hard:
        path, score = viterbi(trans, emis, words)
        post = np.zeros((n, length, t))
        post[np.arange(n)[:, None], np.arange(length)[None, :], path] = 1
        full = np.concatenate([np.full((n, 1), t), path, np.full((n, 1), t)], axis=1)
        np.add.at(counts, (full[:, :-1], full[:, 1:]), weight[:, None])
        return score, counts, post
    f = np.zeros((length, n, t))
    scale = np.zeros((length + 1, n))
    for i in range(length):
        x = (trans[t, :t][None, :] if i == 0 else f[i - 1] @ trans[:t, :t]) * e[:, i]
        scale[i] = x.sum(axis=1)
        f[i] = x / np.maximum(scale[i], 1e-300)[:, None]
    scale[length] = f[-1] @ trans[:t, t]
    b = np.repeat((trans[:t, t])[None, :], n, axis=0) / np.maximum(scale[length], 1e-300)[:, None]
    post = np.zeros((n, length, t))
    for i in range(length - 1, -1, -1):
        post[:, i] = f[i] * b
        eb = e[:, i] * b / np.maximum(scale[i], 1e-300)[:, None]
        if i:
            counts[:t, :t] += trans[:t, :t] * ((f[i - 1] * weight[:, None]).T @ eb)
            b = eb @ trans[:t, :t].T
        else:
            counts[t, :t] += trans[t, :t] * (weight @ eb)
    counts[:t, t] += weight @ post[:, -1]
    return log0(scale).sum(axis=0), counts, post


def viterbi(trans: np.ndarray, emis: np.ndarray, words: np.ndarray) -> tuple[np.ndarray, np.ndarray]:
    """Best tags and their joint log-probability; ties go to the smallest tag."""
    n, length = words.shape
    t = emis.shape[0]
    lt, le = log0(trans), log0(emis)[:, words].transpose(1, 2, 0)
    best = lt[t, :t][None, :] + le[:, 0]
    back = np.zeros((length, n, t), np.int64)
    for i in range(1, length):
        x = best[:, :, None] + lt[:t, :t][None]
        back[i] = x.argmax(axis=1)
        best = x.max(axis=1) + le[:, i]
    best = best + lt[:t, t][None, :]
    path = np.zeros((n, length), np.int64)
    path[:, -1] = best.argmax(axis=1)
    for i in range(length - 1, 0, -1):
        path[:, i - 1] = back[i][np.arange(n), path[:, i]]
    return path, best.max(axis=1)
