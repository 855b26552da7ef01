"""Distributions of the support (sums of independent yes-no variables) in numpy, for use inside Arrow batches."""

from __future__ import annotations

import numpy as np


def dp(ps: np.ndarray) -> np.ndarray:
    """One factor at a time, O(n^2)."""
    out = np.zeros(len(ps) + 1)
    out[0] = 1.0
    for k, p in enumerate(ps, 1):
        out[1 : k + 1] = out[1 : k + 1] * (1 - p) + out[:k] * p
        out[0] *= 1 - p
    return out


def convolve(a: np.ndarray, b: np.ndarray, fft_min: int = 512) -> np.ndarray:
    if min(len(a), len(b)) < fft_min:
        return np.convolve(a, b)
    n = len(a) + len(b) - 1
    size = 1 << (n - 1).bit_length()
    return np.clip(np.fft.irfft(np.fft.rfft(a, size) * np.fft.rfft(b, size), size)[:n], 0.0, None)


def tree(ps: np.ndarray, leaf: int = 64, fft_min: int = 512) -> np.ndarray:
    """Divide and conquer: halves by direct steps up to ``leaf`` factors, then convolved pairwise."""
    ps = np.asarray(ps, float)
    parts = [dp(ps[i : i + leaf]) for i in range(0, len(ps), leaf)] or [np.ones(1)]
    while len(parts) > 1:
        parts = [convolve(parts[i], parts[i + 1], fft_min) if i + 1 < len(parts) else parts[i] for i in range(0, len(parts), 2)]
    return parts[0]


def tail_dp(ps: np.ndarray, lam: int) -> float:
    """P(support >= lam) with states 0..lam, the last one absorbing."""
    if lam <= 0:
        return 1.0
    state = np.zeros(lam + 1)
    state[0] = 1.0
    for p in ps:
        gone = state[lam - 1] * p
        state[1:lam] = state[1:lam] * (1 - p) + state[: lam - 1] * p
        state[0] *= 1 - p
        state[lam] += gone
    return float(state[lam])


def charfn_tail(values: np.ndarray, counts: np.ndarray, lam: int) -> float:
    """P(support >= lam) from a histogram of probabilities: inverse transform of the characteristic function, geometric sums for the tail."""
    n = int(counts.sum())
    if lam <= 0:
        return 1.0
    if lam > n:
        return 0.0
    w = 2 * np.pi * np.arange(n + 1) / (n + 1)
    z = np.exp(1j * w)
    log = np.zeros(n + 1, complex)
    for p, c in zip(values, counts, strict=True):
        f = 1 - p + p * z
        log += c * (np.log(np.maximum(np.abs(f), 1e-300)) + 1j * np.angle(f))
    with np.errstate(invalid="ignore", divide="ignore"):
        kernel = np.where(w == 0, n - lam + 1, np.exp(-1j * w * lam) * (1 - np.exp(-1j * w * (n + 1 - lam))) / (1 - np.exp(-1j * w)))
    return float(np.clip((np.exp(log) * kernel).real.sum() / (n + 1), 0, 1))


def trim(offset: int, pmf: np.ndarray, eps: float) -> tuple[int, np.ndarray, float]:
    """Without the ends that hold at most ``eps`` of mass together; the discarded mass is returned."""
    up, down = np.cumsum(pmf), np.cumsum(pmf[::-1])
    lo, hi = int(np.searchsorted(up, eps / 2, "right")), int(np.searchsorted(down, eps / 2, "right"))
    hi = max(lo + 1, len(pmf) - hi)
    return offset + lo, pmf[lo:hi], float(pmf[:lo].sum() + pmf[hi:].sum())


def windowed(ps: np.ndarray, eps: float = 1e-12, leaf: int = 64) -> tuple[int, np.ndarray, float]:
    """(offset, window, discarded mass): only states near the mean, so memory grows as the standard deviation."""
    parts = [trim(0, dp(ps[i : i + leaf]), eps) for i in range(0, len(ps), leaf)] or [(0, np.ones(1), 0.0)]
    while len(parts) > 1:
        parts = [merge(parts[i], parts[i + 1], eps) if i + 1 < len(parts) else parts[i] for i in range(0, len(parts), 2)]
    return parts[0]


def merge(one: tuple[int, np.ndarray, float], other: tuple[int, np.ndarray, float], eps: float) -> tuple[int, np.ndarray, float]:
    """Convolution of two windows (offset, window, discarded mass), trimmed where ``eps`` is positive."""
    (o1, a, d1), (o2, b, d2) = one, other
    o, c, d = trim(o1 + o2, convolve(a, b), eps) if eps else (o1 + o2, convolve(a, b), 0.0)
    return o, c, d + d1 + d2


def ends(pmf: np.ndarray, offset: int, lam: int, tau: float, lost: float) -> tuple[float, int, bool]:
    """(tail at ``lam``, psup, whether mass ``lost`` anywhere can change neither psup nor whether the tail exceeds ``tau``)."""
    t, count = tail(pmf, lam, offset), psup(pmf, tau, offset)
    return t, count, (t > tau + ROUNDOFF or t + lost <= tau) and count == psup(pmf, max(0.0, tau - lost), offset)


#: What rounding can add to a computed tail.
ROUNDOFF = 1e-13


def tail(pmf: np.ndarray, lam: int, offset: int = 0) -> float:
    return float(min(1.0, pmf[max(0, lam - offset) :].sum())) if lam > offset else 1.0


def psup(pmf: np.ndarray, tau: float, offset: int = 0) -> int:
    """Largest count i with P(support >= i) > tau (strictly)."""
    upper = np.cumsum(pmf[::-1])[::-1]
    hit = np.flatnonzero(upper > tau)
    return offset + int(hit[-1]) if len(hit) else 0


def update(pmf: np.ndarray, removed: np.ndarray, added: np.ndarray) -> np.ndarray:
    """A distribution with some factors divided out (from the stable end) and others folded in."""
    out = np.asarray(pmf, float)
    for p in removed:
        n = len(out) - 1
        new = np.empty(n)
        if p <= 0.5:
            carry = 0.0
            for k in range(n):
                carry = new[k] = (out[k] - (p * carry if k else 0.0)) / (1 - p)
        else:
            carry = 0.0
            for k in range(n - 1, -1, -1):
                carry = new[k] = (out[k + 1] - ((1 - p) * carry if k < n - 1 else 0.0)) / p
        out = np.clip(new, 0, None)
    return convolve(out, tree(added)) if len(added) else out
