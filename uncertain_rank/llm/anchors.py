"""Content-chosen anchors: every long enough stretch of bytes has one, found from its bytes alone."""

from __future__ import annotations

from dataclasses import dataclass

import numpy as np

from uncertain_rank.llm.textbytes import prefix_hash, span_hash

_U = np.uint64


@dataclass
class Anchors:
    """One entry per anchor: text, hash, byte place, and the first and last start of the windows it stands for."""

    text: np.ndarray
    hash: np.ndarray
    place: np.ndarray
    low: np.ndarray
    high: np.ndarray


def find_anchors(raw: np.ndarray, offsets: np.ndarray, window: int, gram: int) -> Anchors:
    """The leftmost least-hashed run of ``gram`` bytes of every ``window`` bytes of each text.

    Places are counted in ``raw``.  Each window has exactly one anchor, and equal
    windows have it at the same distance from their start.
    """
    none = np.zeros(0, np.int64)
    span = window - gram + 1
    if len(raw) < window:
        return Anchors(none, none.astype(_U), none, none, none)
    sums = prefix_hash(raw)
    at = np.arange(len(raw) - gram + 1)
    hashes = span_hash(sums, at, at + gram)
    key = (hashes & _U(0xFFFFFFFF00000000)) | at.astype(_U)
    blocks = -(-len(key) // span)
    padded = np.full(blocks * span, ~_U(0), _U)
    padded[: len(key)] = key
    table = padded.reshape(blocks, span)
    ahead = np.minimum.accumulate(table, axis=1).ravel()
    behind = np.minimum.accumulate(table[:, ::-1], axis=1)[:, ::-1].ravel()
    starts = len(raw) - window + 1
    best = np.minimum(behind[:starts], ahead[span - 1 : span - 1 + starts]) & _U(0xFFFFFFFF)
    text = np.searchsorted(offsets, np.arange(starts), "right") - 1
    valid = np.arange(starts) + window <= offsets[text + 1]
    first = valid.copy()
    first[1:] &= ~valid[:-1] | (best[1:] != best[:-1]) | (text[1:] != text[:-1])
    last = valid.copy()
    last[:-1] &= ~valid[1:] | first[1:]
    low, high = np.flatnonzero(first), np.flatnonzero(last)
    place = best[low].astype(np.int64)
    return Anchors(text[low], hashes[place], place, low, high)
