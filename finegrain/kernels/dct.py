"""Orthonormal type-II cosine transform and its inverse along axis 0, by one FFT of the same length."""

from __future__ import annotations

from functools import lru_cache

import numpy as np


@lru_cache(maxsize=32)
def _twiddle(n: int) -> np.ndarray:
    w = np.exp(-0.5j * np.pi * np.arange(n) / n) * np.sqrt(2.0 / n)
    w[0] /= np.sqrt(2.0)
    return w


@lru_cache(maxsize=32)
def _shuffle(n: int) -> np.ndarray:
    """Even places rising, then odd places falling."""
    return np.concatenate([np.arange(0, n, 2), np.arange(1, n, 2)[::-1]])


def _column(w: np.ndarray, ndim: int) -> np.ndarray:
    return w.reshape(-1, *[1] * (ndim - 1))


def dct(x: np.ndarray) -> np.ndarray:
    n = len(x)
    half = np.fft.rfft(x[_shuffle(n)], axis=0)
    w = _column(_twiddle(n), x.ndim)
    k = n // 2 + 1
    out = np.empty(x.shape)
    v = half * w[:k]
    out[:k] = v.real
    # The other half follows from the symmetry of a real signal's FFT: X[n-k] is minus the imaginary part.
    if n > 1:
        m = (n - 1) // 2
        out[n - m :] = -v.imag[1 : m + 1][::-1]
    return out


def idct(s: np.ndarray) -> np.ndarray:
    n = len(s)
    flipped = np.zeros_like(s, dtype=float)
    flipped[1:] = s[:0:-1]
    w = _column(_twiddle(n), s.ndim)
    k = n // 2 + 1
    scale = np.full(n, n / 2.0)
    scale[0] = n
    v = (s - 1j * flipped)[:k] * np.conj(w[:k]) * _column(scale, s.ndim)[:k]
    if n > 1:
        v[0] = s[0] * np.sqrt(n)
    y = np.fft.irfft(v, n=n, axis=0)
    out = np.empty(s.shape)
    out[_shuffle(n)] = y
    return out


def dictionary(n: int) -> np.ndarray:
    """The transform as a dense matrix; row k is the k-th cosine."""
    k, t = np.arange(n)[:, None], np.arange(n)[None, :]
    d = np.sqrt(2.0 / n) * np.cos(np.pi * k * (2 * t + 1) / (2 * n))
    d[0] /= np.sqrt(2.0)
    return d


def compact(x: np.ndarray, share: float) -> np.ndarray:
    """Keep the largest ``share`` of the coefficients, drop the rest, go back."""
    s = dct(x)
    keep = max(1, int(np.ceil(share * len(s) - 1e-9)))
    order = np.lexsort((np.arange(len(s)), -np.abs(s)))
    out = np.zeros_like(s)
    out[order[:keep]] = s[order[:keep]]
    return idct(out)
