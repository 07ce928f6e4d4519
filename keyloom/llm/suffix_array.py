"""Suffix arrays by two-stage sorting, in vector operations, and the adjacent common prefixes.

Only suffixes that are smaller than their successors are sorted directly; the others are then induced by one scan over
the buckets of first symbols. Order is exact for the first `depth` symbols, which is all that is asked for here.
"""

from __future__ import annotations

import numpy as np

from .common import U64


def smaller_than_next(text: np.ndarray) -> np.ndarray:
    """Whether each suffix is smaller than the next one; the last is taken to be."""
    n = len(text)
    sign = np.zeros(n, np.int8)
    sign[:-1] = np.sign(text[1:].astype(np.int16) - text[:-1])
    sign[-1] = 1
    decided = np.where(sign != 0, np.arange(n), n)
    decided = np.minimum.accumulate(decided[::-1])[::-1]  # equal symbols take the type of the run's end
    return sign[decided] > 0


def _ranks(keys: np.ndarray) -> np.ndarray:
    order = np.argsort(keys)
    fresh = np.ones(len(keys), bool)
    fresh[1:] = keys[order[1:]] != keys[order[:-1]]
    out = np.empty(len(keys), np.int64)
    out[order] = np.cumsum(fresh)
    return out


def sort_direct(text: np.ndarray, small: np.ndarray, depth: int) -> np.ndarray:
    """Positions of the small suffixes in order.

    Sampled positions are the small ones and every sixth that follows one in a run of others. The symbols (with their
    types) from one sampled position to the next form a name; names are ranked, and ranks of twice as many names are
    made from pairs of ranks until they span the depth.
    """
    n = len(text)
    place = np.arange(n)
    last = np.maximum.accumulate(np.where(small, place, 0))
    at = np.flatnonzero(small | ((place - last) % 6 == 0))
    end = np.append(at[1:], n - 1)
    code = (text.astype(U64) << U64(1)) | small.astype(U64)
    code = np.concatenate([code, np.zeros(8, U64)])
    key = np.zeros(len(at), U64)
    for k in range(7):
        key = key << U64(9) | np.where(at + k <= end, code[at + k] + U64(1), U64(0))
    rank, step = _ranks(key), 1
    while True:
        reach = at[step:] - at[:-step] if step < len(at) else np.zeros(0, np.int64)
        if rank.max(initial=0) == len(at) or not len(reach) or reach.min() >= depth:
            break
        later = np.zeros(len(at), np.int64)
        later[:-step] = rank[step:]
        rank = _ranks((rank << 32 | later).view(U64))
        step *= 2
    order = np.argsort(rank, kind="stable")
    order = at[order]
    return order[small[order]]


def suffix_array(text: np.ndarray, depth: int) -> np.ndarray:
    """text: unsigned bytes that end with a 0. Equal to the exact suffix array as far as `depth` symbols tell suffixes apart."""
    small = smaller_than_next(text)
    direct = sort_direct(text, small, depth)
    first = text[direct]
    cut = np.searchsorted(first, np.arange(257))
    waiting: list[list[np.ndarray]] = [[] for _ in range(256)]
    out = []
    for c in range(256):
        parts, now = [], np.concatenate(waiting[c]) if waiting[c] else np.zeros(0, np.int64)
        while len(now):  # runs of one symbol
            parts.append(now)
            before = now[now > 0] - 1
            now = before[(text[before] == c) & ~small[before]]
        bucket = np.concatenate([*parts, direct[cut[c] : cut[c + 1]]])
        if not len(bucket):
            continue
        out.append(bucket)
        before = bucket[bucket > 0] - 1
        before = before[(text[before] > c) & ~small[before]]
        symbol = text[before]
        order = np.argsort(symbol, kind="stable")
        found = symbol[order]
        edges = np.flatnonzero(np.diff(found)) + 1
        for group in np.split(before[order], edges):
            if len(group):
                waiting[text[group[0]]].append(group)
    return np.concatenate(out) if out else np.zeros(0, np.int64)


def common_prefixes(text: np.ndarray, order: np.ndarray, most: int) -> np.ndarray:
    """Length of what each suffix in order shares with the one before it, up to most symbols; the first has 0."""
    wide = np.concatenate([text, np.zeros(16, np.uint8)])
    words = np.lib.stride_tricks.sliding_window_view(wide, 8)
    words = np.ascontiguousarray(words[: len(text) + 1]).view("<u8")[:, 0]
    out = np.zeros(len(order), np.int64)
    live = np.arange(1, len(order))
    for done in range(0, most, 8):
        if not len(live):
            break
        a, b = order[live] + done, order[live - 1] + done
        inside = np.maximum(a, b) < len(words)
        live, a, b = live[inside], a[inside], b[inside]
        diff = words[a] ^ words[b]
        low = diff & (~diff + np.uint64(1))
        shared = np.where(diff == 0, 8, np.log2(np.maximum(low, 1).astype(np.float64)).astype(np.int64) // 8)
        out[live] += shared
        live = live[shared == 8]
    return np.minimum(out, most)
