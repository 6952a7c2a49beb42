"""Linear-chain conditional random fields in numpy: marginals, Viterbi paths and gradients over many sequences at once.

Sequences lie one after the other in `emit` (rows of label scores), cut by `offs`. Each step of the
recursions handles the sequences still running, longest first.
"""

from __future__ import annotations

import numpy as np


def _steps(offs: np.ndarray):
    """First rows of the sequences, longest first, and for each step how many still run."""
    lengths = np.diff(offs)
    order = np.argsort(-lengths, kind="stable")
    firsts, ordered = offs[:-1][order], lengths[order]
    longest = int(ordered[0]) if len(ordered) else 0
    running = np.searchsorted(-ordered, -np.arange(longest), side="left")
    return firsts, ordered, running


def _logsum(x: np.ndarray, axis: int) -> np.ndarray:
    top = x.max(axis=axis, keepdims=True)
    return np.squeeze(top, axis) + np.log(np.exp(x - top).sum(axis=axis))


def marginals(emit: np.ndarray, offs: np.ndarray, trans: np.ndarray, pairs: bool = False):
    """Posterior of each label in each row by forward-backward, scaled; with `pairs` also log Z and the summed label pairs."""
    firsts, lengths, running = _steps(offs)
    n, k = emit.shape
    top = emit.max(axis=1, keepdims=True) if n else emit
    e = np.exp(emit - top)
    move = np.exp(trans)
    alpha, beta, scale = np.empty_like(e), np.ones_like(e), np.ones(n, e.dtype)
    state = np.ones((0, k), e.dtype)
    for t, m in enumerate(running):
        at = firsts[:m] + t
        state = e[at] if t == 0 else (state[:m] @ move) * e[at]
        total = state.sum(axis=1)
        state = state / total[:, None]
        alpha[at], scale[at] = state, total
    back = np.ones((len(firsts), k), e.dtype)
    for t in range(len(running) - 1, 0, -1):
        at = firsts[: running[t]] + t
        back[: running[t]] = ((back[: running[t]] * e[at]) @ move.T) / scale[at][:, None]
        beta[at - 1] = back[: running[t]]
    posterior = alpha * beta
    posterior /= np.maximum(posterior.sum(axis=1, keepdims=True), 1e-30)
    if not pairs:
        return posterior
    inner = np.ones(n, bool)
    inner[offs[:-1][np.diff(offs) > 0]] = False
    at = np.flatnonzero(inner)
    joint = np.einsum("ni,ij,nj->nij", alpha[at - 1], move, e[at] * beta[at] / scale[at][:, None], optimize=True)
    joint /= np.maximum(joint.sum(axis=(1, 2), keepdims=True), 1e-30)
    log_z = float(np.log(scale).sum() + top.sum())
    return posterior, log_z, joint.sum(axis=0)


def viterbi(emit: np.ndarray, offs: np.ndarray, trans: np.ndarray) -> np.ndarray:
    """The best label of each row; of equal paths the smaller label is taken."""
    firsts, lengths, running = _steps(offs)
    n, k = emit.shape
    came, path = np.zeros((n, k), np.int8), np.zeros(n, np.int8)
    state = emit[firsts[: running[0]]].copy() if len(running) else emit[:0]
    final = state.copy()
    for t in range(1, len(running)):
        m = running[t]
        at = firsts[:m] + t
        options = final[:m, :, None] + trans[None]
        came[at] = options.argmax(axis=1)
        final[:m] = options.max(axis=1) + emit[at]
    if not len(running):
        return path
    label = final.argmax(axis=1).astype(np.int64)
    for t in range(len(running) - 1, -1, -1):
        at = firsts[: running[t]] + t
        own = label[: running[t]]
        path[at] = own
        if t:
            label[: running[t]] = came[at, own]
    return path


def loss(emit, offs, trans, labels):
    """Negative log likelihood and its gradients by emission scores and transitions."""
    posterior, log_z, joint = marginals(emit, offs, trans, pairs=True)
    rows = np.arange(len(labels))
    inner = np.ones(len(labels), bool)
    inner[offs[:-1][np.diff(offs) > 0]] = False
    at = np.flatnonzero(inner)
    seen = np.zeros_like(trans)
    np.add.at(seen, (labels[at - 1], labels[at]), 1)
    value = log_z - float(emit[rows, labels].sum()) - float((seen * trans).sum())
    posterior[rows, labels] -= 1
    return value, posterior, joint - seen


class Adam:
    def __init__(self, *shapes, rate: float):
        self.rate, self.t = rate, 0
        self.m = [np.zeros(s, np.float32) for s in shapes]
        self.v = [np.zeros(s, np.float32) for s in shapes]

    def step(self, values, gradients) -> None:
        self.t += 1
        for x, g, m, v in zip(values, gradients, self.m, self.v, strict=True):
            m += 0.1 * (g - m)
            v += 0.001 * (g * g - v)
            x -= self.rate * (m / (1 - 0.9**self.t)) / (np.sqrt(v / (1 - 0.999**self.t)) + 1e-8)
