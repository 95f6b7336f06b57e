"""Lagrange weights and their contractions over bordered atoms, in numpy."""

from __future__ import annotations

import numpy as np


def nodes(order: int) -> np.ndarray:
    """Grid offsets of a kernel: -(q/2 - 1) .. q/2."""
    if order < 1 or (order > 1 and order % 2):
        raise ValueError("the order is 1 or even")
    return np.array([0]) if order == 1 else np.arange(-(order // 2 - 1), order // 2 + 1)


def weights(f: np.ndarray, order: int, derivative: int = 0) -> np.ndarray:
    """[points, order] weights of the interpolating polynomial, or of its first or second derivative, at fractions f."""
    s = nodes(order).astype(float)
    f = np.asarray(f, float)[:, None]
    out = np.zeros((len(f), len(s)))
    for i, a in enumerate(s):
        rest = np.delete(s, i)
        scale = 1.0 / np.prod(a - rest)
        if derivative == 0:
            out[:, i] = np.prod(f - rest, axis=1) * scale
        elif derivative == 1:
            out[:, i] = sum(np.prod(f - np.delete(rest, j), axis=1) for j in range(len(rest))) * scale
        else:
            out[:, i] = sum(np.prod(f - np.delete(np.delete(rest, j), k), axis=1) for j in range(len(rest)) for k in range(len(rest) - 1)) * scale
    return out


def gather(cube: np.ndarray, base: np.ndarray, order: int) -> np.ndarray:
    """[points, q, q, q] neighbourhoods out of a stored atom; base: place of the voxel below, in stored coordinates."""
    s, (_, b, c) = nodes(order), cube.shape
    around = ((s[:, None, None] * b + s[:, None]) * c + s).ravel()
    at = ((base[:, 0] * b + base[:, 1]) * c + base[:, 2])[:, None] + around
    return np.take(cube.reshape(-1), at).reshape(len(base), order, order, order)


def contract(block: np.ndarray, wx: np.ndarray, wy: np.ndarray, wz: np.ndarray) -> np.ndarray:
    """One axis after the other, without a threaded library: many workers share a machine."""
    return np.einsum("ni,ni->n", np.einsum("nij,nj->ni", np.einsum("nijk,nk->nij", block, wz), wy), wx)
