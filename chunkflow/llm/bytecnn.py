"""Byte convolutional network in numpy: training on labelled windows, batched application to windows of whole texts.

Layers: byte embedding, one bank of filters per width, rectifier, maximum over the window's positions, further window features, dense layer. A filter of
width w is applied without copying: the embedded batch, seen as rows of w positions from each of w offsets, is multiplied by the bank.
"""

from __future__ import annotations

from dataclasses import dataclass, field

import numpy as np

#: Fixed-length windows; a multiple of every filter width.
WINDOW = 240


def windows(raw: np.ndarray, offsets: np.ndarray, window: int = WINDOW, stride: int = WINDOW) -> tuple[np.ndarray, np.ndarray]:
    """Start and owner of windows that cover every byte of every text; an empty text has one window of padding.

    Each window but a text's first may be moved back so that it ends with the text: all are full if the text is long enough."""
    sizes = np.diff(offsets)
    n = np.maximum(1, -(-(sizes - (window - stride)) // stride))
    owner = np.repeat(np.arange(len(sizes)), n)
    k = np.arange(len(owner)) - np.repeat(np.cumsum(n) - n, n)
    start = np.minimum(k * stride, np.maximum(sizes[owner] - window, 0)) + offsets[:-1][owner]
    return start, owner


def cut(raw: np.ndarray, start: np.ndarray, end: np.ndarray, window: int = WINDOW) -> np.ndarray:
    """The bytes of windows, zero beyond the end of the text."""
    at = start[:, None] + np.arange(window)
    inside = at < end[:, None]
    if not len(raw):
        return np.zeros(at.shape, np.uint8)
    return np.where(inside, raw[np.minimum(at, len(raw) - 1)], 0).astype(np.uint8)


@dataclass
class ByteCnn:
    classes: int
    widths: tuple[int, ...] = (3, 5)
    filters: int = 16
    dim: int = 8
    extra: int = 0  # further features of a window beside the pooled filters
    seed: int = 1
    params: dict = field(default_factory=dict)

    def __post_init__(self):
        if not self.params:
            r = np.random.default_rng(self.seed)
            p = {"emb": r.normal(0, 0.5, (256, self.dim))}
            for w in self.widths:
                p[f"w{w}"] = r.normal(0, 1 / np.sqrt(w * self.dim * 0.25), (w * self.dim, self.filters))
                p[f"b{w}"] = np.zeros(self.filters)
            n = self.filters * len(self.widths) + self.extra
            p |= {"out": r.normal(0, 1 / np.sqrt(n), (n, self.classes)), "bias": np.zeros(self.classes)}
            self.params = {k: v.astype(np.float32) for k, v in p.items()}

    def pooled(self, x: np.ndarray, places: bool = False):
        """Maximum of each filter over each window (rectified); with places, also where it is."""
        p, (b, size) = self.params, x.shape
        flat = p["emb"][x.ravel()].ravel()
        best, where = [], []
        for w in self.widths:
            top = np.full((b, self.filters), -np.inf, np.float32)
            spot = np.zeros((b, self.filters), np.int64)
            for r in range(w):
                rows = (b * size - r) // w
                h = flat[r * self.dim : (r + rows * w) * self.dim].reshape(rows, w * self.dim) @ p[f"w{w}"]
                if r:  # the last row of a window would reach into the next one
                    h = np.concatenate([h, np.zeros((b * size // w - rows, self.filters), np.float32)]).reshape(b, size // w, -1)[:, :-1]
                else:
                    h = h.reshape(b, size // w, -1)
                if places:
                    i = h.argmax(axis=1)
                    v = np.take_along_axis(h, i[:, None], 1)[:, 0]
                    spot = np.where(v > top, i * w + r, spot)
                    top = np.maximum(top, v)
                else:
                    np.maximum(top, h.max(axis=1), out=top)
            best.append(np.maximum(top + p[f"b{w}"], 0))
            where.append(spot)
        return (np.concatenate(best, 1), where) if places else np.concatenate(best, 1)

    def logits(self, x: np.ndarray, extra: np.ndarray | None = None) -> np.ndarray:
        h = self.pooled(x)
        if self.extra:
            h = np.concatenate([h, extra], 1)
        return h @ self.params["out"] + self.params["bias"]

    def fit(self, x: np.ndarray, y: np.ndarray, extra: np.ndarray | None = None, weight: np.ndarray | None = None, epochs: int = 6, batch: int = 128, rate: float = 0.006) -> ByteCnn:
        """Adam on the cross entropy; the same input gives the same parameters."""
        r = np.random.default_rng(self.seed)
        weight = np.ones(len(x), np.float32) if weight is None else weight.astype(np.float32)
        m = {k: np.zeros_like(v) for k, v in self.params.items()}
        v2 = {k: np.zeros_like(v) for k, v in self.params.items()}
        step, total = 0, max(1, epochs * -(-len(x) // batch))
        for _ in range(epochs):
            order = r.permutation(len(x))
            for at in range(0, len(x), batch):
                i = order[at : at + batch]
                g = self._gradient(x[i], y[i], extra[i] if self.extra else None, weight[i])
                step += 1
                lr = rate * (1 - step / (total + 1)) + 1e-4
                for k, d in g.items():
                    m[k] = 0.9 * m[k] + 0.1 * d
                    v2[k] = 0.999 * v2[k] + 0.001 * d * d
                    self.params[k] -= (lr * (m[k] / (1 - 0.9**step)) / (np.sqrt(v2[k] / (1 - 0.999**step)) + 1e-8)).astype(np.float32)
        return self

    def _gradient(self, x, y, extra, weight) -> dict:
        p, b = self.params, len(x)
        h, where = self.pooled(x, places=True)
        full = np.concatenate([h, extra], 1) if self.extra else h
        z = full @ p["out"] + p["bias"]
        z -= z.max(1, keepdims=True)
        q = np.exp(z)
        q /= q.sum(1, keepdims=True)
        q[np.arange(b), y] -= 1
        q *= (weight / max(weight.sum(), 1e-9))[:, None]
        g = {"out": full.T @ q, "bias": q.sum(0), "emb": np.zeros_like(p["emb"])}
        back = (q @ p["out"].T)[:, : h.shape[1]] * (h > 0)
        for k, w in enumerate(self.widths):
            d = back[:, k * self.filters : (k + 1) * self.filters]  # b x filters
            at = np.minimum(where[k][:, :, None] + np.arange(w), x.shape[1] - 1)
            seen = np.take_along_axis(x[:, None, :], at, 2)  # bytes below each filter's best place
            e = p["emb"][seen].reshape(b, self.filters, -1)
            g[f"w{w}"] = np.einsum("bfk,bf->kf", e, d)
            g[f"b{w}"] = d.sum(0)
            flow = d[:, :, None] * p[f"w{w}"].T[None]
            np.add.at(g["emb"], seen.ravel(), flow.reshape(-1, self.dim))
        return g


def by_blocks(n: int, block: int):
    for at in range(0, n, block):
        yield slice(at, min(n, at + block))


def sum_by(owner: np.ndarray, values: np.ndarray, n: int) -> np.ndarray:
    """Column sums per owner; owners ascend and each has a row."""
    return np.add.reduceat(values, np.searchsorted(owner, np.arange(n)), axis=0)
