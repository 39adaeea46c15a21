"""A small text convolution network in numpy, for word ids and for bytes.

Ids (one or several a position, whose embeddings are summed) are embedded, convolved by filters of several widths, and the responses
max-pooled: over the whole text, or over overlapping chunks (two half-chunks each)
whose maxima are then combined by maximum and by mean.  One logistic output.
For scoring, embedding and filters are multiplied out into one table per tap.
"""

from __future__ import annotations

from dataclasses import dataclass, field

import numpy as np


@dataclass
class ConvNet:
    vocab: int
    embed: int = 12
    widths: tuple[int, ...] = (1, 2, 3)
    filters: int = 8
    half: int | None = None  #: positions of a half-chunk; None: the whole text is one chunk
    scale: float = 0.05
    seed: int = 7
    weights: dict[str, np.ndarray] = field(default_factory=dict)

    def __post_init__(self):
        if self.weights:
            return
        r = np.random.default_rng(self.seed)
        self.weights["emb"] = (r.normal(size=(self.vocab, self.embed)) * self.scale).astype(np.float32)
        self.weights["emb"][0] = 0
        for w in self.widths:
            self.weights[f"w{w}"] = (r.normal(size=(w, self.embed, self.filters)) * (2 / (w * self.embed)) ** 0.5).astype(np.float32)
            self.weights[f"b{w}"] = np.zeros(self.filters, np.float32)
        n = self.filters * len(self.widths) * (2 if self.half else 1)
        self.weights["out"] = (r.normal(size=n) * 0.3).astype(np.float32)
        self.weights["bias"] = np.zeros(1, np.float32)

    @property
    def pad(self) -> int:
        return max(self.widths) - 1

    def laid_out(self, ids: np.ndarray, offsets: np.ndarray) -> tuple[np.ndarray, np.ndarray, np.ndarray, np.ndarray]:
        """Padded ids, positions where windows may start, half-chunk starts among those, half-chunk offsets of the texts."""
        lengths = np.maximum(np.diff(offsets), 1)
        at = np.concatenate([[0], np.cumsum(lengths + self.pad)])
        out = np.zeros((at[-1], *ids.shape[1:]), ids.dtype)
        own = np.repeat(at[:-1] - offsets[:-1], np.diff(offsets)) + np.arange(len(ids))
        out[own] = ids
        begin = np.concatenate([[0], np.cumsum(lengths)])
        where = np.repeat(at[:-1] - begin[:-1], lengths) + np.arange(begin[-1])
        if not self.half:
            return out, where, begin[:-1], np.arange(len(lengths) + 1)
        n = -(-lengths // self.half)
        seg = np.concatenate([[0], np.cumsum(n)])
        starts = np.repeat(begin[:-1], n) + (np.arange(seg[-1]) - np.repeat(seg[:-1], n)) * self.half
        return out, where, starts, seg

    def pooled(self, halves: np.ndarray, seg: np.ndarray) -> tuple[np.ndarray, np.ndarray, np.ndarray]:
        """Features of the texts, chunk maxima, chunk offsets."""
        np.maximum(halves, 0, out=halves)
        if not self.half:
            return halves, halves, seg
        n = np.diff(seg)
        chunks = np.maximum(n - 1, 1)
        at = np.concatenate([[0], np.cumsum(chunks)])
        left = np.repeat(seg[:-1] - at[:-1], chunks) + np.arange(at[-1])
        right = np.minimum(left + 1, np.repeat(seg[1:] - 1, chunks))
        most = np.maximum(halves[left], halves[right])
        mean = np.add.reduceat(most, at[:-1]) / chunks[:, None]
        return np.concatenate([np.maximum.reduceat(most, at[:-1]), mean], 1), most, at

    def fit(self, texts: list[np.ndarray], labels: np.ndarray, epochs: int = 6, batch: int = 32, rate: float = 0.01, decay: float = 1e-4) -> ConvNet:
        p, r = self.weights, np.random.default_rng(self.seed + 1)
        m, v, t = {k: np.zeros_like(x) for k, x in p.items()}, {k: np.zeros_like(x) for k, x in p.items()}, 0
        order = np.arange(len(texts))
        for epoch in range(epochs):
            r.shuffle(order)
            for i in range(0, len(order), batch):
                some = order[i : i + batch]
                ids = np.concatenate([texts[j] for j in some])
                g = self.gradient(ids, np.concatenate([[0], np.cumsum([len(texts[j]) for j in some])]), labels[some])
                t += 1
                lr = rate * (1 - 0.8 * epoch / epochs)
                for k, x in p.items():
                    rows = g.pop("rows") if k == "emb" else slice(None)
                    d = g[k] + decay * x[rows] * (k[0] in "ew")
                    m[k][rows] = 0.9 * m[k][rows] + 0.1 * d
                    v[k][rows] = 0.99 * v[k][rows] + 0.01 * d * d
                    x[rows] -= lr * (m[k][rows] / (1 - 0.9**t)) / (np.sqrt(v[k][rows] / (1 - 0.99**t)) + 1e-8)
                p["emb"][0] = 0
        return self

    def gradient(self, ids: np.ndarray, offsets: np.ndarray, labels: np.ndarray) -> dict[str, np.ndarray]:
        p, n = self.weights, len(labels)
        x, where, starts, seg = self.laid_out(ids, offsets)
        e = p["emb"][x] if x.ndim == 1 else p["emb"][x].sum(1)
        seg_of = np.repeat(np.arange(len(starts)), np.diff(np.append(starts, len(where))))
        halves, best = [], []
        for w in self.widths:
            y = sum(e[where + k] @ p[f"w{w}"][k] for k in range(w)) + p[f"b{w}"]
            top = np.maximum.reduceat(y, starts)
            first = np.empty(top.shape, np.int64)
            for f in range(self.filters):
                hit = np.flatnonzero(y[:, f] == top[seg_of, f])
                s = seg_of[hit]
                new = np.append(True, s[1:] != s[:-1])
                first[s[new], f] = where[hit[new]]
            halves.append(top)
            best.append(first)
        h = np.concatenate(halves, 1)
        feats, most, at = self.pooled(h, seg)
        z = feats @ p["out"] + p["bias"]
        prob = 1 / (1 + np.exp(-np.clip(z, -30, 30)))
        dz = ((prob - labels) / n).astype(np.float32)
        g = {"out": feats.T @ dz, "bias": dz.sum(keepdims=True)}
        df = dz[:, None] * p["out"]
        if self.half:
            width = most.shape[1]
            chunks = np.diff(at)
            text_of = np.repeat(np.arange(n), chunks)
            dm = df[text_of, width:] / chunks[text_of, None]
            top = np.maximum.reduceat(most, at[:-1])
            is_top = most == top[text_of]
            dm = dm + df[text_of, :width] * is_top / np.maximum(np.add.reduceat(is_top, at[:-1], dtype=np.float32)[text_of], 1)
            left = np.repeat(seg[:-1] - at[:-1], chunks) + np.arange(at[-1])
            right = np.minimum(left + 1, np.repeat(seg[1:] - 1, chunks))
            dh = np.zeros_like(h)
            take_left = h[left] >= h[right]
            np.add.at(dh, left, dm * take_left)
            np.add.at(dh, right, dm * ~take_left)
        else:
            dh = df
        dh = dh * (h > 0)
        rows, parts = [], []
        for i, w in enumerate(self.widths):
            d = dh[:, i * self.filters : (i + 1) * self.filters]
            g[f"b{w}"] = d.sum(0)
            gw = np.zeros_like(p[f"w{w}"])
            for f in range(self.filters):
                live = np.flatnonzero(d[:, f])
                if not len(live):
                    continue
                for k in range(w):
                    at_k = best[i][live, f] + k
                    gw[k, :, f] = e[at_k].T @ d[live, f]
                    own = x[at_k].reshape(len(live), -1)
                    rows.append(own.ravel())
                    parts.append(np.repeat(d[live, f], own.shape[1])[:, None] * p[f"w{w}"][k, :, f])
            g[f"w{w}"] = gw
        touched, inverse = np.unique(np.concatenate(rows or [np.zeros(1, np.int64)]), return_inverse=True)
        ge = np.zeros((len(touched), self.embed), np.float32)
        np.add.at(ge, inverse, np.concatenate(parts or [np.zeros((1, self.embed), np.float32)]))
        return g | {"emb": ge, "rows": touched}

    def tables(self) -> dict[tuple[int, int], np.ndarray]:
        return {(w, k): np.ascontiguousarray(self.weights["emb"] @ self.weights[f"w{w}"][k]) for w in self.widths for k in range(w)}

    def score(self, ids: np.ndarray, offsets: np.ndarray, tables: dict | None = None) -> np.ndarray:
        """Probabilities of the texts."""
        x, where, starts, seg = self.laid_out(ids, offsets)
        halves = []
        if x.ndim == 1:
            tables = tables or self.tables()
        else:  # several ids a position: their embeddings are summed, then convolved
            e = self.weights["emb"][x[:, 0]]
            for i in range(1, x.shape[1]):
                e += self.weights["emb"][x[:, i]]
        for w in self.widths:
            y = None
            for k in range(w):
                z = tables[w, k][x[where + k]] if x.ndim == 1 else e[where + k] @ self.weights[f"w{w}"][k]
                y = z if y is None else np.add(y, z, out=y)
            halves.append(np.maximum.reduceat(y, starts) + self.weights[f"b{w}"])
        feats, _, _ = self.pooled(np.concatenate(halves, 1), seg)
        z = feats @ self.weights["out"] + self.weights["bias"]
        return 1 / (1 + np.exp(-np.clip(z.astype(np.float64), -30, 30)))
