"""The residual network in numpy: forward, backward, and Adam.

Arrays are (batch, time, channels). Three blocks of three convolutions (kernels 8, 5, 3) with batch normalisation and a
shortcut, the mean over time, and a dense layer with sigmoid outputs.
"""

from __future__ import annotations

import io

import numpy as np

from profilespark.sizing import NetSpec

EPS, MOMENTUM = 1e-5, 0.9
#: Values of the widest layer that a sub-batch of inference holds, so that it stays in cache.
SUB_VALUES = 1 << 17


def init(spec: NetSpec, seed: int = 0) -> dict[str, np.ndarray]:
    """Weights by name; running moments are kept beside them as ``.mean`` and ``.var``."""
    rng = np.random.default_rng(seed)
    p: dict[str, np.ndarray] = {}

    def conv(name: str, k: int, c: int, f: int) -> None:
        p[f"{name}.w"] = rng.normal(0, np.sqrt(2 / (k * c)), (k, c, f))
        p[f"{name}.g"], p[f"{name}.b"] = np.ones(f), np.zeros(f)
        p[f"{name}.mean"], p[f"{name}.var"] = np.zeros(f), np.ones(f)

    c = spec.J
    for i, f in enumerate(spec.filters):
        if c != f:
            conv(f"{i}.s", 1, c, f)
        for j, k in enumerate(spec.kernels):
            conv(f"{i}.{j}", k, c, f)
            c = f
    p["out.w"] = rng.normal(0, np.sqrt(1 / c), (c, spec.n_out))
    p["out.b"] = np.zeros(spec.n_out)
    return p


def fixed(spec: NetSpec, slope: float, steps: float) -> dict[str, np.ndarray]:
    """Weights by a rule, for checks: the first channel's positive part passes through the shortcuts, and output o is the sigmoid of
    ``slope`` times its mean over time plus ``steps`` times o."""
    p = init(spec)
    for name, w in p.items():
        if name.endswith(".w"):
            p[name] = np.zeros(w.shape)
        elif name.endswith(".var"):
            p[name] = np.full(w.shape, 1 - EPS)
    for i in range(3):
        if f"{i}.s.w" in p:
            p[f"{i}.s.w"][0, 0, 0] = 1.0
    p["out.w"][0, :] = slope
    p["out.b"] = steps * np.arange(spec.n_out)
    return p


def trainable(name: str) -> bool:
    return not name.endswith((".mean", ".var"))


def _columns(x: np.ndarray, k: int, left: int) -> np.ndarray:
    """(batch time, k channels): for every place the k places from ``left`` before it, zeros beyond the ends."""
    n, t, c = x.shape
    if k == 1:
        return x.reshape(n * t, c)
    padded = np.zeros((n, t + k - 1, c), x.dtype)
    padded[:, left : left + t] = x
    s0, s1, s2 = padded.strides
    return np.lib.stride_tricks.as_strided(padded, (n, t, k * c), (s0, s1, s2)).reshape(n * t, k * c)


def _sum(x: np.ndarray) -> np.ndarray:
    """Sums of the columns, as a product, which is faster than a sum over many short rows."""
    return np.ones(len(x), x.dtype) @ x


class Net:
    """A network with its weights; ``train`` forward passes use the batch's moments and update the running ones.

    Between convolutions, values stand as rows (batch time, channels), so each convolution is one matrix product in either direction.
    """

    def __init__(self, spec: NetSpec, weights: dict[str, np.ndarray]):
        self.spec, self.p = spec, weights

    def _unit(self, name: str, x: np.ndarray, train: bool, tape: list) -> np.ndarray:
        p = self.p
        w = p[f"{name}.w"]
        k, c, f = w.shape
        cols = _columns(x.reshape(*self.shape, c), k, (k - 1) // 2)
        y = cols @ w.reshape(-1, f)
        if train:
            mean = _sum(y) / len(y)
            y -= mean
            var = np.einsum("ij,ij->j", y, y) / len(y)
            p[f"{name}.mean"] = MOMENTUM * p[f"{name}.mean"] + (1 - MOMENTUM) * mean
            p[f"{name}.var"] = MOMENTUM * p[f"{name}.var"] + (1 - MOMENTUM) * var
        else:
            var = p[f"{name}.var"]
            y -= p[f"{name}.mean"]
        inv = 1 / np.sqrt(var + EPS)
        y *= inv
        tape.append((name, cols, y, inv))
        out = y * p[f"{name}.g"]
        out += p[f"{name}.b"]
        return out

    def forward(self, x: np.ndarray, train: bool = False) -> np.ndarray:
        """Outputs (batch, J S) of inputs (batch, M, J)."""
        tape: list = []
        self.shape = n, t = x.shape[:2]
        x = x.reshape(n * t, -1)
        for i, f in enumerate(self.spec.filters):
            short = self._unit(f"{i}.s", x, train, tape) if f"{i}.s.w" in self.p else x
            y = x
            for j in range(3):
                y = self._unit(f"{i}.{j}", y, train, tape)
                if j == 2:
                    y += short
                tape.append(y > 0)
                np.maximum(y, 0, out=y)
            x = y
        pooled = x.reshape(n, t, -1).mean(axis=1)
        out = 1 / (1 + np.exp(-np.clip(pooled @ self.p["out.w"] + self.p["out.b"], -40, 40)))
        self.tape, self.pooled, self.out = tape, pooled, out
        return out

    def _unit_back(self, dy: np.ndarray, grads: dict, deeper: bool = True) -> np.ndarray | None:
        name, cols, h, inv = self.tape.pop()
        w, gain = self.p[f"{name}.w"], self.p[f"{name}.g"]
        k, c, f = w.shape
        grads[f"{name}.g"], grads[f"{name}.b"] = g, b = np.einsum("ij,ij->j", dy, h), _sum(dy)
        # The normalisation's gradient: the batch's moments depend on the values as well.
        dx = h * (-g / len(dy))
        dx += dy
        dx -= b / len(dy)
        dx *= inv * gain
        grads[f"{name}.w"] = (cols.T @ dx).reshape(k, c, f)
        if not deeper:
            return None
        # What a place gives to the k places around it comes back from these: the same product with the kernel turned round.
        return _columns(dx.reshape(*self.shape, f), k, k // 2) @ w[::-1].transpose(0, 2, 1).reshape(k * f, c)

    def backward(self, target: np.ndarray, loss: str = "mse") -> dict[str, np.ndarray]:
        """Gradients of the mean loss of the last training pass: ``mse`` or ``bce``."""
        out, grads = self.out, {}
        n, t = self.shape
        d = (out - target) / out.size
        d = d * 2 * out * (1 - out) if loss == "mse" else d
        grads["out.w"], grads["out.b"] = self.pooled.T @ d, d.sum(axis=0)
        dx = np.repeat((d @ self.p["out.w"].T) / t, t, axis=0)
        for i in reversed(range(3)):
            for j in reversed(range(3)):
                dx = dx * self.tape.pop()
                if j == 2:
                    dshort = dx
                # Nothing is learned before the first layer.
                dx = self._unit_back(dx, grads, deeper=i + j > 0)
            back = self._unit_back(dshort, grads, deeper=i > 0) if f"{i}.s.w" in self.p else dshort
            dx = dx + back if i else None
        return grads


def loss_of(out: np.ndarray, target: np.ndarray, loss: str = "mse") -> float:
    if loss == "mse":
        return float(((out - target) ** 2).mean())
    o = np.clip(out, 1e-9, 1 - 1e-9)
    return float(-(target * np.log(o) + (1 - target) * np.log(1 - o)).mean())


class Adam:
    def __init__(self, lr: float = 1e-3, state: dict | None = None):
        self.lr, self.state = lr, state or {"t": np.zeros(1)}

    def step(self, p: dict[str, np.ndarray], grads: dict[str, np.ndarray]) -> None:
        s = self.state
        s["t"] = s["t"] + 1
        t = float(s["t"][0])
        for name, g in grads.items():
            m = s[f"m:{name}"] = 0.9 * s.get(f"m:{name}", 0.0) + 0.1 * g
            v = s[f"v:{name}"] = 0.999 * s.get(f"v:{name}", 0.0) + 0.001 * g * g
            p[name] = p[name] - self.lr * (m / (1 - 0.9**t)) / (np.sqrt(v / (1 - 0.999**t)) + 1e-8)


def dump(arrays: dict[str, np.ndarray]) -> bytes:
    out = io.BytesIO()
    np.savez(out, **arrays)
    return out.getvalue()


def load(blob: bytes) -> dict[str, np.ndarray]:
    with np.load(io.BytesIO(blob)) as z:
        return {k: z[k] for k in z.files}


def quantise(weights: dict[str, np.ndarray]) -> dict[str, np.ndarray]:
    """Weights rounded to 8-bit steps per array, as they would run on a small device; moments stay."""
    out = {}
    for name, w in weights.items():
        step = np.abs(w).max() / 127 if w.size and np.abs(w).max() > 0 else 1.0
        out[name] = np.round(w / step) * step if name.endswith(".w") else w
    return out


class Inference:
    """A network for prediction only: normalisation folded into the convolutions, single precision, small sub-batches that stay in cache."""

    def __init__(self, spec: NetSpec, weights: dict[str, np.ndarray], sub: int | None = None):
        widest = spec.M * max(w.shape[0] * w.shape[1] for name, w in weights.items() if name.endswith(".w") and w.ndim == 3)
        self.spec, self.sub = spec, sub or min(64, max(8, SUB_VALUES // widest))
        self.units: dict[str, tuple[np.ndarray, np.ndarray, int]] = {}
        for name in {k.rsplit(".", 1)[0] for k in weights if k.endswith(".mean")}:
            scale = weights[f"{name}.g"] / np.sqrt(weights[f"{name}.var"] + EPS)
            w = weights[f"{name}.w"] * scale
            self.units[name] = (w.reshape(-1, w.shape[2]).astype(np.float32), (weights[f"{name}.b"] - weights[f"{name}.mean"] * scale).astype(np.float32), w.shape[0])
        self.head = weights["out.w"].astype(np.float32), weights["out.b"].astype(np.float32)

    def _unit(self, name: str, x: np.ndarray) -> np.ndarray:
        w, b, k = self.units[name]
        n, t = x.shape[:2]
        y = _columns(x, k, (k - 1) // 2) @ w
        y += b
        return y.reshape(n, t, -1)

    def __call__(self, x: np.ndarray) -> np.ndarray:
        """Outputs (batch, J S) of inputs (batch, M, J)."""
        return np.concatenate([self._part(x[at : at + self.sub].astype(np.float32)) for at in range(0, len(x), self.sub)])

    def _part(self, x: np.ndarray) -> np.ndarray:
        for i in range(3):
            short = self._unit(f"{i}.s", x) if f"{i}.s" in self.units else x
            for j in range(3):
                x = self._unit(f"{i}.{j}", x)
                if j == 2:
                    x += short
                np.maximum(x, 0, out=x)
        out = x.mean(axis=1) @ self.head[0] + self.head[1]
        return 1 / (1 + np.exp(-np.clip(out, -40, 40)))
