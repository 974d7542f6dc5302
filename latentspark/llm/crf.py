"""Linear-chain conditional random fields over many sequences at once, in numpy.

State 0 is the reference: emissions hold log-potentials of states 1.., and every sequence begins after
a virtual state 0.  Sequences are cut into segments of ``STEP`` positions; the product of each
segment's transfer matrices is taken for all segments side by side, a short pass per sequence joins the
segments, and a second side-by-side pass fills in the positions.  The result is the exact
forward-backward recursion in about 2 * STEP + longest / STEP array operations.
"""

from __future__ import annotations

import numpy as np

STEP = 64


class Layout:
    def __init__(self, offs: np.ndarray):
        n = np.diff(offs)
        per = -(-n // STEP)
        seq = np.repeat(np.arange(len(n)), per)
        first = np.concatenate([[0], np.cumsum(per)])
        nth = np.arange(len(seq)) - first[seq]
        start, size = offs[:-1][seq] + nth * STEP, np.minimum(STEP, n[seq] - nth * STEP)
        order = np.argsort(-size, kind="stable")  # full segments first: those still going are a leading slice
        self.start, self.size = start[order], size[order]
        place = np.empty(len(seq), np.int64)
        place[order] = np.arange(len(seq))
        by_length = np.argsort(-per, kind="stable")
        self.joined = []
        for s in range(int(per.max()) if len(per) else 0):
            live = by_length[: int((per > s).sum())]
            self.joined.append((live, place[first[live] + s]))
        self.n_seq, self.n_seg = len(n), len(seq)
        self.live = [int(np.searchsorted(-self.size, -k, "left")) for k in range(STEP)]


def forward_backward(emit: np.ndarray, trans: np.ndarray, offs: np.ndarray, lay: Layout | None = None):
    """Normalised alpha and beta (n, S); emit is (n, S - 1), trans (S, S), both log-potentials."""
    lay = lay or Layout(offs)
    s = len(trans)
    full = np.concatenate([np.zeros((len(emit), 1)), emit], 1)
    psi = np.exp(full - full.max(1, keepdims=True))
    t = np.exp(trans - trans.max())
    alpha, beta = np.empty((len(emit), s)), np.empty((len(emit), s))
    whole = np.tile(np.eye(s), (lay.n_seg, 1, 1))
    for k in range(STEP):
        m = lay.live[k]
        if not m:
            break
        a = (whole[:m] @ t) * psi[lay.start[:m] + k][:, None, :]
        whole[:m] = a / a.max((1, 2))[:, None, None]
    into, out = np.empty((lay.n_seg, s)), np.empty((lay.n_seg, s))
    v = np.zeros((lay.n_seq, s))
    v[:, 0] = 1
    for live, seg in lay.joined:
        into[seg] = v[live]
        x = (v[live][:, None, :] @ whole[seg])[:, 0]
        v[live] = x / x.sum(1, keepdims=True)
    v = np.ones((lay.n_seq, s))
    for live, seg in reversed(lay.joined):
        out[seg] = v[live]
        x = (whole[seg] @ v[live][:, :, None])[:, :, 0]
        v[live] = x / x.sum(1, keepdims=True)
    for k in range(STEP):
        m = lay.live[k]
        if not m:
            break
        at = lay.start[:m] + k
        x = (into[:m] @ t) * psi[at]
        x /= x.sum(1, keepdims=True)
        into[:m] = alpha[at] = x
    for k in range(STEP - 1, -1, -1):
        m = lay.live[k]
        if not m:
            continue
        at = lay.start[:m] + k
        beta[at] = out[:m]
        x = (out[:m] * psi[at]) @ t.T
        out[:m] = x / x.sum(1, keepdims=True)
    return alpha, beta, psi, t


def marginals(emit: np.ndarray, trans: np.ndarray, offs: np.ndarray) -> np.ndarray:
    if not len(emit):
        return np.zeros((0, len(trans)))
    alpha, beta, _, _ = forward_backward(emit, trans, offs)
    p = alpha * beta
    return p / p.sum(1, keepdims=True)


def viterbi(emit: np.ndarray, trans: np.ndarray, offs: np.ndarray) -> np.ndarray:
    """The most likely states; ties go to the smaller state."""
    n = np.diff(offs)
    order = np.argsort(-n, kind="stable")
    s = len(trans)
    full = np.concatenate([np.zeros((len(emit), 1)), emit], 1)
    back = np.zeros((len(emit), s), np.int64)
    path = np.zeros(len(emit), np.int64)
    score = np.full((len(n), s), -np.inf)
    score[:, 0] = 0
    longest = int(n.max()) if len(n) else 0
    for k in range(longest):
        live = order[: int((n > k).sum())]
        at = offs[:-1][live] + k
        x = score[live][:, :, None] + trans
        back[at] = x.argmax(1)
        score[live] = x.max(1) + full[at]
    state = score.argmax(1)
    for k in range(longest - 1, -1, -1):
        live = order[: int((n > k).sum())]
        at = offs[:-1][live] + k
        path[at] = state[live]
        state[live] = back[at, state[live]]
    return path


class Ragged:
    """Features of positions, any number for each: ``ids`` from ``edges[i]`` to ``edges[i + 1]`` are those of position i."""

    def __init__(self, ids: np.ndarray, edges: np.ndarray):
        self.ids, self.edges = ids, edges
        self.row = np.repeat(np.arange(len(edges) - 1), np.diff(edges))


class Model:
    """Weights of hashed features (the last row is the absent feature and stays 0) and transitions."""

    def __init__(self, size: int, states: int):
        self.size = size
        self.weight = np.zeros((size + 1, states - 1))
        self.trans = np.zeros((states, states))

    def emit(self, features: list[np.ndarray]) -> np.ndarray:
        out = 0.0
        for f in features:
            if isinstance(f, Ragged):
                out = out + np.stack([np.bincount(f.row, weights=w[f.ids], minlength=len(f.edges) - 1) for w in self.weight.T], 1)
            else:
                out = out + self.weight[f]
        return out

    def marginals(self, features: list[np.ndarray], offs: np.ndarray) -> np.ndarray:
        return marginals(self.emit(features), self.trans, offs)

    def viterbi(self, features: list[np.ndarray], offs: np.ndarray) -> np.ndarray:
        return viterbi(self.emit(features), self.trans, offs)

    def fit(self, batches, epochs: int = 8, rate: float = 0.3, decay: float = 1e-4) -> Model:
        """Adaptive gradient ascent on the likelihood of labelled sequences; ``batches`` can be gone through again and again, a batch is (features, offs, states)."""
        g2w, g2t = np.full_like(self.weight, 1e-3), np.full_like(self.trans, 1e-3)
        s = len(self.trans)
        for _ in range(epochs):
            for features, offs, y in batches:
                if not len(y):
                    continue
                alpha, beta, psi, t = forward_backward(self.emit(features), self.trans, offs)
                p = alpha * beta
                p /= p.sum(1, keepdims=True)
                heads = offs[:-1][np.diff(offs) > 0]
                before = np.zeros_like(alpha)
                before[1:] = alpha[:-1]
                before[heads] = np.eye(s)[0]
                prior = np.zeros(len(y), np.int64)
                prior[1:] = y[:-1]
                prior[heads] = 0
                right = psi * beta
                pair = before[:, :, None] * right[:, None, :] * t
                pair /= pair.sum((1, 2))[:, None, None]
                gt = np.bincount(prior * s + y, minlength=s * s).reshape(s, s) - pair.sum(0)
                for c in range(1, s):
                    miss = (y == c) - p[:, c]
                    big = np.flatnonzero(np.abs(miss) > 1e-6)
                    g = np.zeros(self.size + 1)
                    for f in features:
                        at, w = (f.ids, np.where(np.abs(miss) > 1e-6, miss, 0)[f.row]) if isinstance(f, Ragged) else (f[big], miss[big])
                        g += np.bincount(at, weights=w, minlength=self.size + 1)
                    g[self.size] = 0
                    g -= decay * self.weight[:, c - 1]
                    g2w[:, c - 1] += g * g
                    self.weight[:, c - 1] += rate * g / np.sqrt(g2w[:, c - 1])
                g2t += gt * gt
                self.trans += rate * gt / np.sqrt(g2t)
        return self
