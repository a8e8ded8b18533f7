"""Orthogonal kernels on small dense blocks (numpy only).

A factored block keeps its reflectors in the compact form ``I - V T V'``, with one triangular ``T`` for every ``ib``
columns; ``T`` is stored as ``ib`` rows by as many columns as there are reflectors. Stacked kernels put a triangle on
top of a block: there the upper part of ``V`` is the identity and only the lower part is kept. ``bottom_triangular``
says that the lower block is a triangle as well, so reflectors only reach down to the diagonal.
"""

from __future__ import annotations

import numpy as np


def reflector(x: np.ndarray) -> tuple[np.ndarray, float, float]:
    """``v`` (first entry 1), ``tau``, ``beta`` with ``(I - tau v v') x = beta e1``."""
    v, rest = np.array(x, float), np.linalg.norm(x[1:])
    if rest == 0:
        v[:] = 0
        v[0] = 1
        return v, 0.0, float(x[0])
    beta = -np.copysign(np.hypot(x[0], rest), x[0])
    v /= x[0] - beta
    v[0] = 1
    return v, (beta - x[0]) / beta, float(beta)


def rotation(a: float, b: float) -> tuple[float, float, float]:
    """Cosine, sine and the length that the rotation leaves in the first entry."""
    r = np.hypot(a, b)
    return (1.0, 0.0, 0.0) if r == 0 else (a / r, b / r, float(r))


def accumulate(v: np.ndarray, tau: np.ndarray) -> np.ndarray:
    """Upper triangular ``T`` of a product of reflectors, the columns of ``v``."""
    k = len(tau)
    t = np.zeros((k, k))
    for j in range(k):
        t[:j, j] = -tau[j] * (t[:j, :j] @ (v[:, :j].T @ v[:, j]))
        t[j, j] = tau[j]
    return t


def strips(k: int, ib: int):
    return [(s, min(s + ib, k)) for s in range(0, k, ib)]


def padded(ts: list[np.ndarray], k: int, ib: int) -> np.ndarray:
    out = np.zeros((ib, k))
    for (a, b), t in zip(strips(k, ib), ts):
        out[: b - a, a:b] = t
    return out


def tile_factor(a: np.ndarray, ib: int = 40) -> tuple[np.ndarray, np.ndarray, np.ndarray]:
    """QR of a block: the upper factor (same shape as the block, zero below), ``V`` unit lower, ``T``."""
    r = np.array(a, float)
    m, n = r.shape
    k = min(m, n)
    v, ts = np.zeros((m, k)), []
    for s, e in strips(k, ib):
        tau = np.zeros(e - s)
        for j in range(s, e):
            w, tau[j - s], beta = reflector(r[j:, j])
            v[j:, j] = w
            r[j:, j + 1 : e] -= tau[j - s] * np.outer(w, w @ r[j:, j + 1 : e])
            r[j, j], r[j + 1 :, j] = beta, 0
        t = accumulate(v[:, s:e], tau)
        ts.append(t)
        r[:, e:] -= v[:, s:e] @ (t.T @ (v[:, s:e].T @ r[:, e:]))
    return r, v, padded(ts, k, ib)


def tile_apply(v: np.ndarray, t: np.ndarray, c: np.ndarray, trans: bool = True) -> np.ndarray:
    """``Q'c`` or ``Qc`` for the reflectors of ``tile_factor``."""
    out, ib = np.array(c, float), t.shape[0]
    for s, e in strips(v.shape[1], ib) if trans else strips(v.shape[1], ib)[::-1]:
        w, tt = v[:, s:e], t[: e - s, s:e]
        out -= w @ ((tt.T if trans else tt) @ (w.T @ out))
    return out


def stack_factor(r: np.ndarray, b: np.ndarray, ib: int = 40, bottom_triangular: bool = False) -> tuple[np.ndarray, np.ndarray, np.ndarray]:
    """QR of ``[r; b]`` with ``r`` triangular in its first rows: the new top, lower part of ``V``, ``T``."""
    top, low = np.array(r, float), np.array(b, float)
    n = min(top.shape)
    v, ts = np.zeros((low.shape[0], n)), []
    for s, e in strips(n, ib):
        tau = np.zeros(e - s)
        for j in range(s, e):
            h = min(j + 1, low.shape[0]) if bottom_triangular else low.shape[0]
            w, tau[j - s], beta = reflector(np.r_[top[j, j], low[:h, j]])
            v[:h, j] = w[1:]
            x = tau[j - s] * (top[j, j + 1 : e] + w[1:] @ low[:h, j + 1 : e])
            top[j, j + 1 : e] -= x
            low[:h, j + 1 : e] -= np.outer(w[1:], x)
            top[j, j], low[:h, j] = beta, 0
        t = stacked_t(v[:, s:e], tau)
        ts.append(t)
        x = t.T @ (top[s:e, e:] + v[:, s:e].T @ low[:, e:])
        top[s:e, e:] -= x
        low[:, e:] -= v[:, s:e] @ x
    return top, v, padded(ts, n, ib)


def stacked_t(v: np.ndarray, tau: np.ndarray) -> np.ndarray:
    """As ``accumulate``: the identity on top adds nothing off the diagonal."""
    return accumulate(v, tau)


def square_fold(r, b, ib: int = 40):
    return stack_factor(r, b, ib)


def tri_merge(r1, r2, ib: int = 40):
    return stack_factor(r1, r2, ib, bottom_triangular=True)


def stack_apply(v: np.ndarray, t: np.ndarray, top: np.ndarray, low: np.ndarray, trans: bool = True) -> tuple[np.ndarray, np.ndarray]:
    """``Q'`` or ``Q`` of a stacked factorization on two blocks; of the upper one as many rows change as there are reflectors."""
    top, low, ib = np.array(top, float), np.array(low, float), t.shape[0]
    for s, e in strips(v.shape[1], ib) if trans else strips(v.shape[1], ib)[::-1]:
        tt = t[: e - s, s:e]
        x = (tt.T if trans else tt) @ (top[s:e] + v[:, s:e].T @ low)
        top[s:e] -= x
        low -= v[:, s:e] @ x
    return top, low


square_fold_apply = tri_merge_apply = stack_apply


def canonical(r: np.ndarray) -> np.ndarray:
    """Rows with a negative diagonal change sign, which makes the factor of a full-rank matrix unique."""
    sign = np.where(np.diag(r) < 0, -1.0, 1.0)
    out = np.array(r, float)
    out[: len(sign)] *= sign[:, None]
    return out + 0.0


def pack(r: np.ndarray) -> np.ndarray:
    """The upper triangle (or trapezoid), row by row."""
    return r[np.triu_indices(r.shape[0], 0, r.shape[1])]


def unpack(a: np.ndarray, n: int) -> np.ndarray:
    """Back from ``pack``; a factor of fewer than ``n`` rows is filled up with zero rows."""
    out, at = np.zeros((n, n)), 0
    for i in range(n):
        if at >= len(a):
            break
        out[i, i:] = a[at : at + n - i]
        at += n - i
    return out


def upper(a: np.ndarray) -> np.ndarray:
    """The square upper factor of a block, fast (library QR, no reflectors kept)."""
    n = a.shape[1]
    r = np.linalg.qr(a, mode="r") if len(a) else np.zeros((0, n))
    return np.vstack([r, np.zeros((n - len(r), n))]) if len(r) < n else r


def solve_upper(r: np.ndarray, c: np.ndarray) -> np.ndarray:
    out = np.array(c, float)
    for i in range(len(r) - 1, -1, -1):
        out[i] = (out[i] - r[i, i + 1 :] @ out[i + 1 :]) / r[i, i]
    return out


def cond_estimate(r: np.ndarray) -> float:
    return float(np.linalg.cond(r))
