"""A byte-level convolutional classifier in numpy: embedding, filters of several widths, max pooling, softmax.

Texts are read in windows of fixed length that cover all their bytes: windows start a hop apart, the last one ends with
the text, and a short text is padded with byte 0. A filter is applied at every byte offset of a window at which it ends
inside it. Training and scoring use the same forward pass.
"""

from __future__ import annotations

from dataclasses import dataclass, field

import numpy as np

LENGTH, HOP = 256, 224


def windows(data: np.ndarray, ends: np.ndarray, length: int = LENGTH, hop: int = HOP) -> tuple[np.ndarray, np.ndarray]:
    """All windows of texts laid end to end, and which text each belongs to."""
    size = np.diff(ends)
    count = np.maximum(1, -(-(size - length) // hop) + 1)
    of = np.repeat(np.arange(len(size)), count)
    nth = np.arange(len(of)) - np.repeat(np.cumsum(count) - count, count)
    start = np.minimum(nth * hop, np.maximum(0, size - length)[of])
    padded = np.concatenate([data, np.zeros(length, np.uint8)])
    out = np.lib.stride_tricks.sliding_window_view(padded, length)[ends[:-1][of] + start]
    short = np.flatnonzero(size[of] < length)
    if len(short):
        out[short] = np.where(np.arange(length) < size[of[short], None], out[short], 0)
    return out, of


@dataclass
class ByteCnn:
    """Parameters of the network; widths has (filter width, number of filters) pairs."""

    classes: int
    widths: tuple[tuple[int, int], ...]
    depth: int = 8
    seed: int = 1
    p: dict[str, np.ndarray] = field(default_factory=dict)

    def __post_init__(self) -> None:
        rng = np.random.default_rng(self.seed)
        self.reach = max(w for w, _ in self.widths)
        filters = sum(n for _, n in self.widths)
        mask = np.zeros((self.reach * self.depth, filters), np.float32)
        at = 0
        for width, n in self.widths:
            mask[: width * self.depth, at : at + n] = 1 / np.sqrt(width * self.depth)
            at += n
        self.mask = (mask > 0).astype(np.float32)
        spare = self.reach - np.repeat(*map(np.array, zip(*self.widths, strict=True)))
        late = np.arange(1, self.reach)[:, None] > spare
        #: For the last offsets of a window, which reach beyond it: 0 where a filter still fits, else minus infinity.
        self.fits = np.where(late, -np.inf, 0).astype(np.float32)
        if not self.p:
            draw = lambda *shape: rng.standard_normal(shape).astype(np.float32)
            self.p = {
                "embed": draw(256, self.depth),
                "filter": draw(*mask.shape) * mask,
                "bias": np.zeros(filters, np.float32),
                "out": draw(filters, self.classes) * np.float32(0.1),
                "shift": np.zeros(self.classes, np.float32),
            }

    def _responses(self, part: np.ndarray) -> tuple[np.ndarray, np.ndarray, np.ndarray]:
        """The windows with room for the widest filter, what lies under it at each offset, and every filter's response."""
        wide = np.pad(part, ((0, 0), (0, self.reach - 1)))
        x = self.p["embed"][wide]
        seen = np.lib.stride_tricks.sliding_window_view(x.reshape(len(part), -1), self.reach * self.depth, axis=1)
        under = np.ascontiguousarray(seen[:, :: self.depth])
        z = (under.reshape(-1, under.shape[2]) @ self.p["filter"]).reshape(len(part), under.shape[1], -1)
        z[:, under.shape[1] - len(self.fits) :] += self.fits
        return wide, under, z

    def logits(self, wins: np.ndarray, block: int = 32) -> np.ndarray:
        out = np.empty((len(wins), self.classes), np.float32)
        for a in range(0, len(wins), block):
            z = self._responses(wins[a : a + block])[2]
            h = np.maximum(z.max(1) + self.p["bias"], 0)
            out[a : a + block] = h @ self.p["out"] + self.p["shift"]
        return out

    def fit(self, wins: np.ndarray, labels: np.ndarray, epochs: int = 6, least_steps: int = 1200, batch: int = 64, rate: float = 0.004) -> ByteCnn:
        """Adam on cross entropy, over more epochs where those give fewer steps than least_steps.

        The order of windows is drawn from the seed, so equal input gives an equal model.
        """
        epochs = max(epochs, -(-least_steps // max(1, -(-len(wins) // batch)))) if len(wins) else 0
        rng = np.random.default_rng(self.seed + 1)
        first = {k: np.zeros_like(v) for k, v in self.p.items()}
        second = {k: np.zeros_like(v) for k, v in self.p.items()}
        step, total = 0, max(1, epochs * -(-len(wins) // batch))
        for _ in range(epochs):
            order = rng.permutation(len(wins))
            for a in range(0, len(order), batch):
                own = order[a : a + batch]
                grads = self._gradients(wins[own], labels[own])
                step += 1
                now = rate * (1 - step / (total + 1))
                for k, g in grads.items():
                    first[k] += 0.1 * (g - first[k])
                    second[k] += 0.01 * (g * g - second[k])
                    self.p[k] -= now * (first[k] / (1 - 0.9**step)) / (np.sqrt(second[k] / (1 - 0.99**step)) + 1e-7)
        return self

    def _gradients(self, part: np.ndarray, labels: np.ndarray) -> dict[str, np.ndarray]:
        p, n = self.p, len(part)
        wide, x, z = self._responses(part)
        top = z.argmax(1)
        m = np.take_along_axis(z, top[:, None], 1)[:, 0] + p["bias"]
        h = np.maximum(m, 0)
        d = softmax(h @ p["out"] + p["shift"])
        d[np.arange(n), labels] -= 1
        d /= n
        dm = (d @ p["out"].T) * (m > 0)
        seen = x[np.arange(n)[:, None], top]
        back = dm[..., None] * p["filter"].T
        grad = np.zeros_like(p["embed"])
        places = top[..., None] + np.arange(self.reach)
        np.add.at(grad, wide[np.arange(n)[:, None, None], places].ravel(), back.reshape(-1, self.depth))
        return {
            "embed": grad,
            "filter": np.einsum("bf,bfk->kf", dm, seen, optimize=True) * self.mask,
            "bias": dm.sum(0),
            "out": h.T @ d,
            "shift": d.sum(0),
        }


def softmax(x: np.ndarray) -> np.ndarray:
    e = np.exp(x - x.max(1, keepdims=True))
    return e / e.sum(1, keepdims=True)


def sampled_windows(data: np.ndarray, ends: np.ndarray, most: int) -> tuple[np.ndarray, np.ndarray]:
    """Of each text at most so many of its windows, evenly spaced over it, for training."""
    wins, of = windows(data, ends)
    count = np.bincount(of, minlength=len(ends) - 1)
    nth = np.arange(len(of)) - np.repeat(np.cumsum(count) - count, count)
    keep = (count[of] <= most) | (np.floor(nth * most / count[of]) != np.floor((nth - 1) * most / count[of]))
    return wins[keep], of[keep]
