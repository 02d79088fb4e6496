"""Small learners in numpy for grouped tasks: SVR, one-class sphere, linear, bagged trees, elimination."""

from __future__ import annotations

from dataclasses import dataclass

import numpy as np


def rbf(a: np.ndarray, b: np.ndarray, gamma: float) -> np.ndarray:
    d = (a * a).sum(1)[:, None] + (b * b).sum(1)[None, :] - 2 * a @ b.T
    return np.exp(-gamma * np.maximum(d, 0))


class Scaler:
    def __init__(self, x: np.ndarray):
        self.mean, sd = x.mean(0), x.std(0)
        self.sd = np.where(sd > 1e-12, sd, 1.0)

    def __call__(self, x: np.ndarray) -> np.ndarray:
        return (x - self.mean) / self.sd


@dataclass
class SVR:
    """Epsilon-insensitive regression.  The constant goes into the kernel (k + 1), so the dual has box constraints
    only and coordinate descent with a closed-form step solves it."""

    c: float = 1.0
    eps: float = 0.1
    gamma: float = 0.1
    sweeps: int = 200

    def fit(self, x: np.ndarray, y: np.ndarray) -> SVR:
        self.x, k = x, rbf(x, x, self.gamma) + 1.0
        self.beta = np.zeros(len(y))
        f, c, diag, goal, rows = np.zeros(len(y)), float(self.c), np.diag(k).tolist(), y.tolist(), list(k)
        for _ in range(self.sweeps):
            most = 0.0
            for i in range(len(y)):
                old = float(self.beta[i])
                r = old - (float(f[i]) - goal[i]) / diag[i]
                size = min(max(0.0, abs(r) - self.eps / diag[i]), c)
                new = size if r > 0 else -size
                if new != old:
                    f += (new - old) * rows[i]
                    self.beta[i] = new
                    most = max(most, abs(new - old))
            if most < 1e-4 * self.c:
                break
        return self

    def predict(self, x: np.ndarray) -> np.ndarray:
        return (rbf(x, self.x, self.gamma) + 1.0) @ self.beta


class Linear:
    def fit(self, x: np.ndarray, y: np.ndarray) -> Linear:
        a = np.c_[x, np.ones(len(x))]
        self.w = np.linalg.lstsq(a.T @ a + 1e-6 * np.eye(a.shape[1]), a.T @ y, rcond=None)[0]
        return self

    def predict(self, x: np.ndarray) -> np.ndarray:
        return np.c_[x, np.ones(len(x))] @ self.w


class Sphere:
    """Support vector data description: the smallest soft sphere around one class, by pairwise dual steps."""

    def __init__(self, nu: float = 0.1, gamma: float = 0.5, steps: int = 2000):
        self.nu, self.gamma, self.steps = nu, gamma, steps

    def fit(self, x: np.ndarray) -> Sphere:
        n = len(x)
        top = max(1.0 / n, 1.0 / (self.nu * n))
        self.x, k = x, rbf(x, x, self.gamma)
        self.alpha = np.full(n, 1.0 / n)
        g = 2 * k @ self.alpha - np.diag(k)
        for _ in range(self.steps):
            up, down = np.where(self.alpha < top - 1e-12, g, np.inf), np.where(self.alpha > 1e-12, g, -np.inf)
            i, j = int(up.argmin()), int(down.argmax())
            if down[j] - up[i] < 1e-6:
                break
            move = min((g[j] - g[i]) / (2 * (k[i, i] + k[j, j] - 2 * k[i, j]) + 1e-12), top - self.alpha[i], self.alpha[j])
            self.alpha[i] += move
            self.alpha[j] -= move
            g += 2 * move * (k[:, i] - k[:, j])
        self.inner = self.alpha @ k @ self.alpha
        edge = (self.alpha > 1e-9) & (self.alpha < top - 1e-9)
        d = self.distance(x)
        self.radius = float(d[edge].mean()) if edge.any() else float(d[self.alpha > 1e-9].max())
        return self

    def distance(self, x: np.ndarray) -> np.ndarray:
        return 1.0 - 2 * rbf(x, self.x, self.gamma) @ self.alpha + self.inner

    def inside(self, x: np.ndarray) -> np.ndarray:
        return self.distance(x) <= self.radius + 1e-9


def _tree(x: np.ndarray, y: np.ndarray, depth: int):
    p = y.mean() if len(y) else 0.0
    if depth == 0 or p in (0.0, 1.0):
        return p
    best = None
    for f in range(x.shape[1]):
        for t in np.unique(np.quantile(x[:, f], np.linspace(0.05, 0.95, 12))):
            left = x[:, f] <= t
            n = left.sum()
            if 0 < n < len(y):
                a, b = y[left].mean(), y[~left].mean()
                gini = n * a * (1 - a) + (len(y) - n) * b * (1 - b)
                if best is None or gini < best[0]:
                    best = gini, f, t, left
    if best is None:
        return p
    _, f, t, left = best
    return f, t, _tree(x[left], y[left], depth - 1), _tree(x[~left], y[~left], depth - 1)


def _ask(tree, x: np.ndarray) -> np.ndarray:
    if not isinstance(tree, tuple):
        return np.full(len(x), tree)
    f, t, a, b = tree
    left = x[:, f] <= t
    out = np.empty(len(x))
    out[left], out[~left] = _ask(a, x[left]), _ask(b, x[~left])
    return out


class BaggedTrees:
    """Trees on balanced bags (all positives, a fresh draw of negatives), each with one vote."""

    def __init__(self, bags: int = 15, depth: int = 4, seed: int = 0):
        self.bags, self.depth, self.seed = bags, depth, seed

    def fit(self, x: np.ndarray, y: np.ndarray) -> BaggedTrees:
        rng, pos, neg = np.random.default_rng(self.seed), np.flatnonzero(y == 1), np.flatnonzero(y == 0)
        self.trees = []
        for _ in range(self.bags):
            take = np.r_[pos, rng.choice(neg, min(len(neg), max(1, len(pos))), replace=False)] if len(neg) else pos
            self.trees.append(_tree(x[take], y[take].astype(float), self.depth))
        return self

    def votes(self, x: np.ndarray) -> np.ndarray:
        return np.mean([_ask(t, x) > 0.5 for t in self.trees], axis=0)


def folds(n: int, k: int, rng: np.random.Generator) -> np.ndarray:
    return rng.permutation(np.arange(n) % k)


def cv_mae(make, x: np.ndarray, y: np.ndarray, fold: np.ndarray) -> float:
    err = np.empty(len(y))
    for k in np.unique(fold):
        t = fold == k
        err[t] = np.abs(make().fit(x[~t], y[~t]).predict(x[t]) - y[t])
    return float(err.mean())


def _without_each(x: np.ndarray, y: np.ndarray, fold: np.ndarray) -> np.ndarray:
    """Cross-validated errors of the linear model without each column in turn: one inverse a fold gives them all, as
    the weights without column j are w - P[:, j] * w[j] / P[j, j]."""
    err = np.zeros(x.shape[1])
    for k in np.unique(fold):
        t = fold == k
        a, b = np.c_[x[~t], np.ones((~t).sum())], np.c_[x[t], np.ones(t.sum())]
        inverse = np.linalg.inv(a.T @ a + 1e-6 * np.eye(a.shape[1]))
        w = inverse @ a.T @ y[~t]
        each = w[:, None] - inverse * (w / np.diag(inverse))
        err += np.abs(b @ each[:, :-1] - y[t][:, None]).sum(0)
    return err / len(y)


def eliminate(x: np.ndarray, y: np.ndarray, fold: np.ndarray) -> np.ndarray:
    """Backward elimination on the linear model's cross-validated error: drop while it does not get worse."""
    keep = np.flatnonzero(x.std(0) > 1e-12)
    best = cv_mae(Linear, x[:, keep], y, fold) if len(keep) else np.inf
    while len(keep) > 1:
        tries = _without_each(x[:, keep], y, fold)
        i = int(np.argmin(tries))
        if tries[i] > best + 1e-12:
            break
        best, keep = tries[i], np.delete(keep, i)
    return keep


def tuned_svr(x: np.ndarray, y: np.ndarray, fold: np.ndarray) -> SVR:
    sd, p = max(float(y.std()), 1e-6), max(1, x.shape[1])
    grid = [(c * sd, e * sd, g / p) for c in (1.0, 10.0) for e in (0.1,) for g in (0.1, 1.0)]
    best = min(grid, key=lambda q: cv_mae(lambda: SVR(*q, sweeps=15), x, y, fold))
    return SVR(*best).fit(x, y)
