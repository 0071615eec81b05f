"""Recurrent layers in numpy with their gradients: a gated recurrent unit and a long short-term memory.

Inputs are already projected: x has shape (steps, batch, gates * hidden). Masked steps keep the state.
"""

from __future__ import annotations

import numpy as np


def sigmoid(x: np.ndarray) -> np.ndarray:
    return 0.5 * np.tanh(0.5 * x) + 0.5


def gru(x: np.ndarray, u: np.ndarray, mask: np.ndarray | None, keep: bool = False):
    """States (steps, batch, hidden); with ``keep`` also what the backward pass needs. Gates: reset, update, new."""
    steps, batch, _ = x.shape
    n = u.shape[0]
    h = np.zeros((batch, n), x.dtype)
    out, cache = np.empty((steps, batch, n), x.dtype), []
    for t in range(steps):
        hu = h @ u
        gates = sigmoid(x[t, :, : 2 * n] + hu[:, : 2 * n])
        r, z = gates[:, :n], gates[:, n:]
        new = np.tanh(x[t, :, 2 * n :] + r * hu[:, 2 * n :])
        after = new + z * (h - new)
        if mask is not None:
            after = np.where(mask[t][:, None], after, h)
        if keep:
            cache.append((h, r, z, new, hu[:, 2 * n :]))
        out[t] = h = after
    return out, cache


def gru_back(dout: np.ndarray, u: np.ndarray, mask: np.ndarray | None, cache: list):
    """(gradient of x, gradient of u)."""
    steps, batch, n = dout.shape
    dx, du, dh = np.zeros((steps, batch, 3 * n), dout.dtype), np.zeros_like(u), np.zeros((batch, n), dout.dtype)
    for t in range(steps - 1, -1, -1):
        h, r, z, new, hn = cache[t]
        total = dh + dout[t]
        live = total if mask is None else total * mask[t][:, None]
        dnew = live * (1 - z) * (1 - new * new)
        dz = live * (h - new) * z * (1 - z)
        dr = dnew * hn * r * (1 - r)
        dhu = np.concatenate([dr, dz, dnew * r], 1)
        dx[t] = np.concatenate([dr, dz, dnew], 1)
        du += h.T @ dhu
        dh = live * z + dhu @ u.T
        if mask is not None:
            dh += total * ~mask[t][:, None]
    return dx, du


def lstm(x: np.ndarray, u: np.ndarray, keep: bool = False):
    """States and cache. Gates: input, forget, output, candidate."""
    steps, batch, _ = x.shape
    n = u.shape[0]
    h, c = np.zeros((batch, n), x.dtype), np.zeros((batch, n), x.dtype)
    out, cache = np.empty((steps, batch, n), x.dtype), []
    for t in range(steps):
        a = x[t] + h @ u
        gates, g = sigmoid(a[:, : 3 * n]), np.tanh(a[:, 3 * n :])
        i, f, o = gates[:, :n], gates[:, n : 2 * n], gates[:, 2 * n :]
        after = f * c + i * g
        tc = np.tanh(after)
        if keep:
            cache.append((h, c, i, f, o, g, tc))
        h, c = o * tc, after
        out[t] = h
    return out, cache


def lstm_back(dout: np.ndarray, u: np.ndarray, cache: list):
    steps, batch, n = dout.shape
    dx, du = np.zeros((steps, batch, 4 * n), dout.dtype), np.zeros_like(u)
    dh, dc = np.zeros((batch, n), dout.dtype), np.zeros((batch, n), dout.dtype)
    for t in range(steps - 1, -1, -1):
        h, c, i, f, o, g, tc = cache[t]
        dh = dh + dout[t]
        dc = dc + dh * o * (1 - tc * tc)
        da = np.concatenate([dc * g * i * (1 - i), dc * c * f * (1 - f), dh * tc * o * (1 - o), dc * i * (1 - g * g)], 1)
        dx[t] = da
        du += h.T @ da
        dh, dc = da @ u.T, dc * f
    return dx, du


class Adam:
    def __init__(self, params: dict[str, np.ndarray], rate: float):
        self.params, self.rate, self.turn = params, rate, 0
        self.m = {k: np.zeros_like(v) for k, v in params.items()}
        self.v = {k: np.zeros_like(v) for k, v in params.items()}

    def step(self, grads: dict[str, np.ndarray], clip: float = 5.0) -> None:
        self.turn += 1
        norm = np.sqrt(sum(float((g * g).sum()) for g in grads.values()))
        scale = min(1.0, clip / (norm + 1e-12))
        for k, g in grads.items():
            g = g * scale
            self.m[k] = 0.9 * self.m[k] + 0.1 * g
            self.v[k] = 0.999 * self.v[k] + 0.001 * g * g
            self.params[k] -= self.rate * (self.m[k] / (1 - 0.9**self.turn)) / (np.sqrt(self.v[k] / (1 - 0.999**self.turn)) + 1e-8)
