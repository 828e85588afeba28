"""Suffix arrays by induced sorting, in numpy.

Suffixes are classified as L or S by comparison with their right neighbour. The leftmost S suffixes (LMS) are
sorted, and their order induces that of all others in two linear sweeps over the buckets of the first byte.
A sweep handles a bucket in waves: all suffixes that are in place are looked at together, and what they
induce is appended to its buckets in order; only runs of one byte need more than one wave.

The LMS substrings are sorted by the same sweeps, named, and the string of names is ranked by doubling until
it is told apart or ``depth`` bytes are covered: prefixes of ``depth`` bytes are all that callers compare.
"""

from __future__ import annotations

import numpy as np

from specres.llm.winnow import Hashed

_TOKENS = np.random.default_rng(3).integers(1, 1 << 63, 257, np.uint64)


def byte_tokens(raw: np.ndarray) -> np.ndarray:
    return _TOKENS[raw]


def classify(text: np.ndarray) -> np.ndarray:
    """True where the suffix is smaller than the one to its right."""
    n = len(text)
    sign = np.sign(text[1:].astype(np.int16) - text[:-1])
    decided = np.where(sign != 0, np.arange(n - 1), n - 1)
    nearest = np.minimum.accumulate(decided[::-1])[::-1]
    out = np.zeros(n, bool)
    known = nearest < n - 1
    out[:-1][known] = sign[nearest[known]] > 0
    return out


def _place(sa: np.ndarray, text: np.ndarray, found: np.ndarray, at: np.ndarray, step: int) -> None:
    """Put suffixes ``found`` into their buckets in order, from ``at`` on in the direction of ``step``."""
    first = text[found]
    order = np.argsort(first, kind="stable")
    first, found = first[order], found[order]
    counts = np.bincount(first, minlength=256)
    used = np.flatnonzero(counts)
    if len(used) == 1:  # one bucket takes all
        c, n = used[0], len(found)
        if step > 0:
            sa[at[c] : at[c] + n] = found
        else:
            sa[at[c] - n : at[c]] = found[::-1]
        at[c] += step * n
        return
    inside = np.arange(len(found), dtype=np.int32) - np.repeat((np.cumsum(counts) - counts).astype(np.int32), counts)
    if step > 0:
        sa[at[first] + inside] = found
    else:
        sa[at[first] - 1 - inside] = found
    at += step * counts


def induce(text: np.ndarray, is_s: np.ndarray, lms: np.ndarray) -> np.ndarray:
    """The suffix array that follows from LMS suffixes in the given order."""
    n = len(text)
    counts = np.bincount(text, minlength=256)
    end = np.cumsum(counts)
    start = end - counts
    present = np.flatnonzero(counts)
    sa = np.full(n, -1, np.int32)
    by_bucket = lms[np.argsort(text[lms], kind="stable")]
    lms_end = np.cumsum(np.bincount(text[lms], minlength=256))
    head = start.copy()
    _place(sa, text, np.array([n - 1]), head, 1)
    for c in present:
        low = start[c]
        while low < head[c]:
            seen, low = sa[low : head[c]], head[c]
            left = seen[seen > 0] - 1
            _place(sa, text, left[~is_s[left]], head, 1)
        own = by_bucket[lms_end[c - 1] if c else 0 : lms_end[c]]
        if len(own):
            _place(sa, text, own - 1, head, 1)
    tail = end.copy()
    for c in present[::-1]:
        high = end[c]
        while high > tail[c]:
            seen, high = sa[tail[c] : high][::-1], tail[c]
            left = seen[seen > 0] - 1
            _place(sa, text, left[is_s[left]], tail, -1)
        seen = sa[start[c] : head[c]][::-1]
        left = seen[seen > 0] - 1
        _place(sa, text, left[is_s[left]], tail, -1)
    return sa


def suffix_array(text: np.ndarray, depth: int = 1 << 62) -> np.ndarray:
    """Start positions in the order of the suffixes of ``text`` (uint8), exact to ``depth`` bytes."""
    n = len(text)
    if n < 2:
        return np.arange(n)
    is_s = classify(text)
    lms = (np.flatnonzero(is_s[1:] & ~is_s[:-1]) + 1).astype(np.int32)
    if len(lms) < 2:
        return induce(text, is_s, lms)
    rough = induce(text, is_s, lms)
    number = np.full(n, -1, np.int32)
    number[lms] = np.arange(len(lms), dtype=np.int32)
    order = number[rough]
    order = order[order >= 0]
    ends = np.append(lms[1:] + 1, n)
    named = Hashed(byte_tokens(text)).slices(lms, ends)
    named[-1] ^= np.uint64(1)  # nothing else ends with the text
    new = np.concatenate(([False], named[order][1:] != named[order][:-1]))
    rank = np.empty(len(lms), np.int64)
    rank[order] = np.cumsum(new) + 1
    step = 1
    while rank.max() < len(lms) and 2 * step < depth:  # an LMS substring is two bytes at least
        behind = np.zeros_like(rank)
        behind[:-step] = rank[step:]
        key = rank * (len(lms) + 1) + behind
        order = np.argsort(key)
        new = np.concatenate(([False], key[order][1:] != key[order][:-1]))
        rank[order] = np.cumsum(new) + 1
        step *= 2
    return induce(text, is_s, lms[np.argsort(rank)])


def common_prefixes(text: np.ndarray, sa: np.ndarray, cap: int) -> np.ndarray:
    """For each position in text order the length, up to ``cap``, that it shares with its predecessor in the array."""
    n = len(text)
    plcp = np.zeros(n, np.int32)
    padded = np.concatenate((text, np.zeros(cap + 8, np.uint8)))
    words = np.ndarray(shape=(len(padded) - 7,), dtype="<u8", buffer=padded.data, strides=(1,))
    at, before = sa[1:], sa[:-1]
    room = np.minimum(cap, n - np.maximum(at, before))
    done = 0
    while len(at) and done < cap:
        differ = words[at + done] ^ words[before + done]
        whole = differ == 0
        same = np.where(whole, 8, (np.frexp((differ & (~differ + np.uint64(1))).astype(np.float64))[1] - 1) // 8)
        plcp[at] = np.minimum(done + same, room)
        at, before, room = at[whole], before[whole], room[whole]
        done += 8
    return plcp
