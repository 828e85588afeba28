"""The transform, its quantisation, and what quantisation leaves in the time domain.

A block of n values has m = n // 2 + 1 stored bins; the others mirror them. Rounding is half to even
everywhere. Decoding repeats exactly the arithmetic that encoding used to find the residual, so the codec
is lossless whatever the accuracy of the transform.
"""

from __future__ import annotations

import numpy as np

#: Inverse transforms: 1 is the library's, 2 sums non-zero coefficients in a fixed order with tables rounded to 2**-40.
FLOAT, FIXED = 1, 2


def bins(n: int) -> int:
    return n // 2 + 1


def dft(x: np.ndarray) -> np.ndarray:
    return np.fft.rfft(x.astype(np.float64), axis=-1)


def idft(f: np.ndarray, n: int) -> np.ndarray:
    return np.fft.irfft(f, n, axis=-1)


def idft_fixed(f: np.ndarray, n: int) -> np.ndarray:
    """The same result on every platform: plain products and sums in the order of the bins, no library transform.

    Takes time in proportion to the coefficients that aren't 0.
    """
    turn = 2 * np.pi * np.arange(n) / n
    cos, sin = (np.rint(np.ldexp(t, 40)) * 2.0**-40 for t in (np.cos(turn), np.sin(turn)))
    at, w = np.arange(n), mirror_weights(n)
    out = np.zeros((len(f), n))
    for i, row in enumerate(f):
        for j in np.flatnonzero(row):
            k = (j * at) % n
            out[i] += row[j].real * w[j] * cos[k]
            out[i] -= row[j].imag * w[j] * sin[k]
    return out / n


def mirror_weights(n: int) -> np.ndarray:
    """How often each stored bin occurs in the whole spectrum."""
    out = np.full(bins(n), 2.0)
    out[0] = 1.0
    if n % 2 == 0:
        out[-1] = 1.0
    return out


def quantize(x: np.ndarray, beta) -> np.ndarray:
    """Integers (as floats) that count steps of 2**beta; ``beta`` may be an array over the blocks."""
    return np.rint(x * np.ldexp(1.0, -np.asarray(beta)))  # products with powers of two are exact


def dequantize(q: np.ndarray, beta) -> np.ndarray:
    return q * np.ldexp(1.0, np.asarray(beta))


def split_components(f: np.ndarray) -> tuple[np.ndarray, np.ndarray]:
    return np.ascontiguousarray(f.real), np.ascontiguousarray(f.imag)


def error_energy(f: np.ndarray, q_re: np.ndarray, q_im: np.ndarray, beta, n: int) -> np.ndarray:
    """Energy of the quantisation error over all n bins of each block."""
    w = mirror_weights(n)
    re, im = dequantize(q_re, beta) - f.real, dequantize(q_im, beta) - f.imag
    return (re * re + im * im) @ w


def predicted_sigma(energy: np.ndarray, n: int) -> np.ndarray:
    return np.sqrt(energy) / n


def approximation(q_re: np.ndarray, q_im: np.ndarray, beta, n: int, version: int = FLOAT) -> np.ndarray:
    """The time-domain integers that the quantised spectrum stands for."""
    f = dequantize(q_re, beta) + 1j * dequantize(q_im, beta)
    return np.rint(idft_fixed(f, n) if version == FIXED else idft(f, n))


def decompose(x: np.ndarray, beta, version: int = FLOAT) -> tuple[np.ndarray, np.ndarray, np.ndarray]:
    """Quantised real and imaginary parts and the integer residual. ``beta``: a number, or one for each block."""
    n = x.shape[-1]
    beta = np.asarray(beta)[..., None] if np.ndim(beta) else beta
    re, im = split_components(dft(x))
    q_re, q_im = quantize(re, beta), quantize(im, beta)
    return q_re, q_im, x - approximation(q_re, q_im, beta, n, version).astype(np.int64)


def recompose(q_re: np.ndarray, q_im: np.ndarray, residual: np.ndarray, beta, n: int, version: int = FLOAT) -> np.ndarray:
    beta = np.asarray(beta)[..., None] if np.ndim(beta) else beta
    return approximation(q_re, q_im, beta, n, version).astype(np.int64) + residual
