"""Choice of the quantisation level, the split of each component and the cut, by estimated bits.

The search is exhaustive in its result but not in its work: histograms of exponents bound the bits of every
level from below, and a level whose bound isn't under the best total so far is not looked at. On equal totals
the smallest level wins, as in a plain ascending search.
"""

from __future__ import annotations

from dataclasses import dataclass

import numpy as np

from specres.kernels import frequency as fq
from specres.kernels import residual as rs
from specres.kernels import spectral as sp
from specres.kernels.bits import bit_length, width_for


_CHUNK = 64


@dataclass
class Choice:
    """What was chosen for each block of a batch, and its estimated bits."""

    beta: np.ndarray
    p_re: np.ndarray
    p_im: np.ndarray
    cut: np.ndarray
    bits_freq: np.ndarray
    bits_resid: np.ndarray

    @property
    def bits(self) -> np.ndarray:
        return self.bits_freq + self.bits_resid


def exponents(f: np.ndarray) -> np.ndarray:
    """Bit length of the integer part of each component, real parts before imaginary ones."""
    both = np.concatenate((f.real, f.imag), axis=1)
    return np.maximum(np.where(both == 0, 0, np.frexp(both)[1]), 0)


def beta_range(f: np.ndarray) -> range:
    """All levels that can matter: from the finest whose integers stay small enough, to the first where all is 0."""
    top = int(exponents(f).max(initial=0))
    return range(max(0, top - 62), top + 2)


def lower_bounds(f: np.ndarray, n: int, betas) -> tuple[np.ndarray, np.ndarray]:
    """For each block and level: bits that no choice can stay under, and a guess of the total to order by."""
    rows = len(f)
    e = exponents(f)
    top = int(e.max(initial=0)) + 1
    key = (np.arange(rows)[:, None] * (top + 1) + e).ravel()
    count = np.bincount(key, minlength=rows * (top + 1)).reshape(rows, -1)
    w = np.tile(sp.mirror_weights(n), 2)
    energy = np.bincount(key, (np.concatenate((f.real, f.imag), axis=1) ** 2 * w).ravel(), rows * (top + 1)).reshape(rows, -1)
    lengths = np.arange(top + 1)
    least, guess = [], []
    for beta in betas:
        longer = lengths > beta
        # a coefficient that isn't 0 takes its bits, a sign, and a bit at least of the width stream
        filled = count[:, longer].sum(axis=1)
        bits = (count * np.where(longer, lengths - beta, 0)).sum(axis=1) + 2 * filled + np.where(filled > 0, fq.FIRST_WIDTH - 2, 0)
        lost = energy[:, lengths < beta].sum(axis=1)
        likely = lost + 2 * count[:, lengths >= beta].sum(axis=1) * 4.0**beta / 12
        least.append(bits + rs.cost_estimate(n, rs.cut_from_sigma(sp.predicted_sigma(lost * (1 - 1e-9), n))))
        guess.append(bits * 1.1 + n * (np.log2(np.maximum(sp.predicted_sigma(likely, n), 0.5)) + 2.5))
    return np.stack(least, 1), np.stack(guess, 1)


def frequency_choice(q_re: np.ndarray, q_im: np.ndarray, split="auto", coder: str = "layered") -> tuple[np.ndarray, np.ndarray, np.ndarray]:
    """Splits and bits of the real and imaginary parts; ranked packing has no split."""
    rows, m = q_re.shape
    b = bit_length(np.concatenate((q_re, q_im)))
    if coder == "ranked":
        bits, p = fq.ranked_cost(b, m), np.zeros(2 * rows, np.int64)
    elif split == "auto":
        p, bits = fq.best_split(b)
    else:
        p, bits = fq.split_at(b, float(split))
    return p[:rows], p[rows:], bits[:rows] + bits[rows:]


def least_frequency_bits(b: np.ndarray, coder: str) -> np.ndarray:
    """Bits that no split of a component stays under: before the split every value takes its length, a sign and a bit of
    the width stream; behind it only what isn't 0, and an index each."""
    rows, m = b.shape
    index = width_for(m)
    filled = b > 0
    some = np.where(filled.any(axis=1), fq.FIRST_WIDTH - 1, 0)
    if coder == "ranked":
        return b.sum(axis=1, dtype=np.int64) + (2 + index) * filled.sum(axis=1) + some
    # widths are maxima of what follows up to the split, so at least the maxima within a chunk wholly before it
    pad = -m % _CHUNK
    chunks = np.pad(b, ((0, 0), (0, pad))).reshape(rows, -1, _CHUNK)
    wide = np.maximum.accumulate(chunks[:, :, ::-1], axis=2).sum(axis=2, dtype=np.int64) + 2 * _CHUNK
    wide[:, -1] -= 2 * pad
    count = (chunks > 0).sum(axis=2)
    split = chunks.sum(axis=2, dtype=np.int64) + 2 * count  # the chunk that the split falls in
    behind = split + index * count
    before = np.cumsum(wide, axis=1) - wide
    after = np.cumsum(behind[:, ::-1], axis=1)[:, ::-1] - behind
    return (before + split + after).min(axis=1) + some


def level_costs(f: np.ndarray, n: int, beta, split="auto", coder: str = "layered", cut: int | None = None, under: np.ndarray | None = None) -> Choice:
    """The choice at given levels: a number or one for each block.

    Splits are only searched where the exact residual estimate and the least bits of the coefficients stay
    ``under`` a total; elsewhere the bits are that bound.
    """
    level = np.broadcast_to(np.asarray(beta), len(f)).astype(np.int64)
    q_re, q_im = sp.quantize(f.real, level[:, None]), sp.quantize(f.imag, level[:, None])
    sigma = sp.predicted_sigma(sp.error_energy(f, q_re, q_im, level[:, None], n), n)
    d = rs.cut_from_sigma(sigma) if cut is None else np.full(len(f), cut)
    resid = rs.cost_estimate(n, d)
    if under is None:
        p_re, p_im, bits = frequency_choice(q_re, q_im, split, coder)
        return Choice(level, p_re, p_im, d, bits, resid)
    bits = least_frequency_bits(bit_length(q_re), coder) + least_frequency_bits(bit_length(q_im), coder)
    p_re, p_im = np.zeros(len(f), np.int64), np.zeros(len(f), np.int64)
    at = np.flatnonzero(bits + resid <= under)
    if len(at):
        p_re[at], p_im[at], bits[at] = frequency_choice(q_re[at], q_im[at], split, coder)
    return Choice(level, p_re, p_im, d, bits, resid)


def search(f: np.ndarray, n: int, betas=None, split="auto", coder: str = "layered", cut: int | None = None, mode: str = "exhaustive") -> Choice:
    """The level of least estimated bits for each block of a batch. ``mode`` "local" stops at the first rise."""
    betas = list(beta_range(f) if betas is None else betas)
    rows = len(f)
    best = Choice(*(np.full(rows, -1) for _ in range(6)))
    total = np.full(rows, np.iinfo(np.int64).max)
    if mode == "local":
        falling = np.ones(rows, bool)
        for beta in betas:
            at = np.flatnonzero(falling)
            if not len(at):
                break
            got = level_costs(f[at], n, beta, split, coder, cut)
            better = got.bits < total[at]
            falling[at[~better]] = False
            _take(best, total, at, got, better)
        return best
    if cut is None:
        least, guess = lower_bounds(f, n, betas)
    else:
        least = guess = np.tile(np.arange(len(betas)), (rows, 1)) * 0
    order = np.argsort(guess, axis=1, kind="stable")
    levels = np.asarray(betas)
    for turn in range(len(betas)):
        which = order[:, turn]
        bound, beta = least[np.arange(rows), which], levels[which]
        at = np.flatnonzero((bound < total) | ((bound == total) & (beta < best.beta)))
        if len(at):
            got = level_costs(f[at], n, beta[at], split, coder, cut, total[at])
            _take(best, total, at, got, (got.bits < total[at]) | ((got.bits == total[at]) & (got.beta < best.beta[at])))
    return best


def _take(best: Choice, total: np.ndarray, at: np.ndarray, got: Choice, better: np.ndarray) -> None:
    for name in ("beta", "p_re", "p_im", "cut", "bits_freq", "bits_resid"):
        getattr(best, name)[at[better]] = getattr(got, name)[better]
    total[at[better]] = got.bits[better]
