"""Linear-chain conditional random field in numpy: likelihood and gradient, L-BFGS, best path, marginals.

Labels are 0 (outside) and 1 (in a company). A sentence is (ids, ptr): the feature ids of its tokens
one after another, and where each token's ids begin. Sentences of one length are handled together.
"""

from __future__ import annotations

import copy

import numpy as np

LABELS = 2


class Batch:
    """Sentences sorted into groups of equal length, their ids flattened once."""

    def __init__(self, sentences: list[list[list[int]]], labels: list[list[int]] | None = None):
        order = sorted(range(len(sentences)), key=lambda k: len(sentences[k]))
        self.order = [k for k in order if len(sentences[k])]
        tokens = [token for k in self.order for token in sentences[k]]
        sizes = np.array([len(t) for t in tokens], np.int64)
        self.ids = np.fromiter((i for t in tokens for i in t), np.int64, int(sizes.sum()))
        self.owner = np.repeat(np.arange(len(tokens)), sizes)
        self.y = None if labels is None else np.array([v for k in self.order for v in labels[k]], np.int64)
        self.groups, at, k = [], 0, 0
        lengths = [len(sentences[j]) for j in self.order]
        while k < len(lengths):
            n = k
            while n < len(lengths) and lengths[n] == lengths[k]:
                n += 1
            self.groups.append((at, n - k, lengths[k]))
            at += (n - k) * lengths[k]
            k = n
        self.tokens = at

    def emissions(self, w: np.ndarray) -> np.ndarray:
        return np.stack([np.bincount(self.owner, w[self.ids, y], self.tokens) for y in range(LABELS)], 1)

    def gradient(self, rest: np.ndarray, size: int) -> np.ndarray:
        """Of the loss in the weights, from its slope in the emissions."""
        return np.stack([np.bincount(self.ids, rest[self.owner, y], size) for y in range(LABELS)], 1)

    def used(self) -> np.ndarray:
        return np.unique(self.ids)

    def renumbered(self, used: np.ndarray) -> Batch:
        """The same sentences with ids that are places in `used`."""
        out = copy.copy(self)
        out.ids = np.searchsorted(used, self.ids)
        return out


class SharedBatch(Batch):
    """Sentences whose tokens hold the features of their word by reference: these are summed once a distinct word."""

    def __init__(self, lengths: np.ndarray, near: tuple[np.ndarray, np.ndarray], word: np.ndarray, own: tuple[np.ndarray, np.ndarray], labels: np.ndarray | None = None):
        """near: ids and count a token; word: a number a token; own: ids and count a word. Tokens stand sentence by sentence."""
        order = np.argsort(lengths, kind="stable")
        self.order = order[lengths[order] > 0].tolist()
        starts = np.cumsum(lengths) - lengths
        sizes = lengths[self.order]
        token = np.repeat(starts[self.order] - (np.cumsum(sizes) - sizes), sizes) + np.arange(sizes.sum())
        ids, counts = near
        begin, kept = np.cumsum(counts) - counts, counts[token]
        self.ids = ids[np.repeat(begin[token] - (np.cumsum(kept) - kept), kept) + np.arange(kept.sum())]
        self.owner, self.tokens, self.token = np.repeat(np.arange(len(token)), kept), len(token), token
        self.word, self.own, self.own_of, self.words = word[token], own[0], np.repeat(np.arange(len(own[1])), own[1]), len(own[1])
        self.y = None if labels is None else labels[token]
        values, first, times = np.unique(sizes, return_index=True, return_counts=True)
        self.groups = [(int(sizes[:k].sum()), int(n), int(v)) for v, k, n in zip(values, first, times, strict=True)]

    def emissions(self, w: np.ndarray) -> np.ndarray:
        shared = np.stack([np.bincount(self.own_of, w[self.own, y], self.words) for y in range(LABELS)], 1)
        return super().emissions(w) + shared[self.word]

    def gradient(self, rest: np.ndarray, size: int) -> np.ndarray:
        shared = [np.bincount(self.word, rest[:, y], self.words)[self.own_of] for y in range(LABELS)]
        return super().gradient(rest, size) + np.stack([np.bincount(self.own, shared[y], size) for y in range(LABELS)], 1)

    def used(self) -> np.ndarray:
        held = np.zeros(self.words, bool)
        held[self.word] = True
        return np.unique(np.concatenate([self.ids, self.own[held[self.own_of]]]))

    def renumbered(self, used: np.ndarray) -> SharedBatch:
        out = super().renumbered(used)
        keep = np.isin(self.own, used)
        out.own, out.own_of = np.searchsorted(used, self.own[keep]), self.own_of[keep]
        return out


def lse(x: np.ndarray, axis: int) -> np.ndarray:
    top = x.max(axis=axis, keepdims=True)
    return np.squeeze(top, axis) + np.log(np.exp(x - top).sum(axis))


def forward_backward(e: np.ndarray, trans: np.ndarray) -> tuple[np.ndarray, np.ndarray, np.ndarray]:
    """Of emissions (B, T, L): logZ (B,), token marginals (B, T, L), expected transition counts (L, L)."""
    b, t, n = e.shape
    f, g = np.empty_like(e), np.zeros_like(e)
    f[:, 0] = e[:, 0]
    for k in range(1, t):
        f[:, k] = e[:, k] + lse(f[:, k - 1, :, None] + trans[None], 1)
    for k in range(t - 2, -1, -1):
        g[:, k] = lse(trans[None] + (e[:, k + 1] + g[:, k + 1])[:, None, :], 2)
    z = lse(f[:, -1], 1)
    marginal = np.exp(f + g - z[:, None, None])
    pair = np.zeros((n, n))
    for k in range(1, t):
        pair += np.exp(f[:, k - 1, :, None] + trans[None] + (e[:, k] + g[:, k])[:, None, :] - z[:, None, None]).sum(0)
    return z, marginal, pair


def loss_and_gradient(batch: Batch, w: np.ndarray, trans: np.ndarray) -> tuple[float, np.ndarray, np.ndarray]:
    """Negative log likelihood without penalty, and its gradient in the weights and the transitions."""
    e = batch.emissions(w)
    loss, rest, g_trans = 0.0, np.zeros_like(e), np.zeros_like(trans)
    for at, count, length in batch.groups:
        part = slice(at, at + count * length)
        z, marginal, pair = forward_backward(e[part].reshape(count, length, LABELS), trans)
        y = batch.y[part].reshape(count, length)
        gold = e[part][np.arange(count * length), y.ravel()].sum() + trans[y[:, :-1], y[:, 1:]].sum()
        loss += z.sum() - gold
        rest[part] = marginal.reshape(-1, LABELS)
        g_trans += pair
        np.add.at(g_trans, (y[:, :-1].ravel(), y[:, 1:].ravel()), -1.0)
    rest[np.arange(batch.tokens), batch.y] -= 1.0
    return float(loss), batch.gradient(rest, len(w)), g_trans


def lbfgs(objective, x: np.ndarray, most: int = 60, tol: float = 1e-4, memory: int = 6) -> tuple[np.ndarray, float]:
    """Minimises objective(x) -> (value, gradient): limited-memory quasi-Newton steps, halved until they descend enough."""
    value, grad = objective(x)
    steps: list[tuple[np.ndarray, np.ndarray, float]] = []
    for _ in range(most):
        q, alphas = grad.copy(), []
        for s, y, rho in reversed(steps):
            a = rho * (s @ q)
            alphas.append(a)
            q -= a * y
        q *= (steps[-1][0] @ steps[-1][1]) / (steps[-1][1] @ steps[-1][1]) if steps else 1.0 / max(1.0, float(np.linalg.norm(grad)))
        for (s, y, rho), a in zip(steps, reversed(alphas), strict=True):
            q += (a - rho * (y @ q)) * s
        slope, size = -(grad @ q), 1.0
        if slope >= 0:
            break
        while size > 1e-6:
            new = x - size * q
            new_value, new_grad = objective(new)
            if new_value <= value + 1e-4 * size * slope:
                break
            size /= 2
        else:
            break
        s, y = new - x, new_grad - grad
        if s @ y > 1e-10:
            steps = [*steps[-(memory - 1) :], (s, y, 1.0 / (s @ y))]
        done = value - new_value <= tol * max(1.0, abs(new_value))
        x, value, grad = new, new_value, new_grad
        if done:
            break
    return x, value


def fit(batch: Batch, size: int, l2: float = 1.0, most: int = 60, tol: float = 1e-4, start: tuple[np.ndarray, np.ndarray] | None = None) -> tuple[np.ndarray, np.ndarray]:
    """Weights (size, L) and transitions (L, L) of least penalised loss; the search may start from another model's."""
    used = batch.used()
    small = batch.renumbered(used)
    n = len(used) * LABELS

    def objective(x: np.ndarray) -> tuple[float, np.ndarray]:
        loss, g, g_trans = loss_and_gradient(small, x[:n].reshape(-1, LABELS), x[n:].reshape(LABELS, LABELS))
        return loss + l2 / 2 * float(x @ x), np.r_[g.ravel(), g_trans.ravel()] + l2 * x

    x, _ = lbfgs(objective, np.zeros(n + LABELS * LABELS) if start is None else np.r_[start[0][used].ravel(), start[1].ravel()], most, tol)
    w = np.zeros((size, LABELS))
    w[used] = x[:n].reshape(-1, LABELS)
    return w, x[n:].reshape(LABELS, LABELS)


def viterbi(batch: Batch, w: np.ndarray, trans: np.ndarray) -> list[list[int]]:
    """The best labels of each sentence of batch.order; of equal scores the lower label."""
    e, out = batch.emissions(w), []
    for at, count, length in batch.groups:
        x = e[at : at + count * length].reshape(count, length, LABELS)
        score, back = x[:, 0], np.zeros((count, length, LABELS), np.int64)
        for k in range(1, length):
            options = score[:, :, None] + trans[None]
            back[:, k] = options.argmax(1)
            score = x[:, k] + options.max(1)
        path = np.empty((count, length), np.int64)
        path[:, -1] = score.argmax(1)
        for k in range(length - 1, 0, -1):
            path[:, k - 1] = back[np.arange(count), k, path[:, k]]
        out += path.tolist()
    return out


def marginals(batch: Batch, w: np.ndarray, trans: np.ndarray) -> list[list[float]]:
    """The chance of label 1 at each token of each sentence of batch.order."""
    e, out = batch.emissions(w), []
    for at, count, length in batch.groups:
        out += forward_backward(e[at : at + count * length].reshape(count, length, LABELS), trans)[1][:, :, 1].tolist()
    return out
