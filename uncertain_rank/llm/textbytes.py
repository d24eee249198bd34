"""Vectorised helpers on Arrow string columns, shared by the text operators.

A *word* is a maximal run of bytes other than the six ASCII white-space
characters.  A *shingle* is a run of ``width`` consecutive words; a text with
fewer words (but at least one) has a single shingle, the run of all its words.
"""

from __future__ import annotations

from collections.abc import Iterator

import numpy as np
import pyarrow as pa

_U = np.uint64
_MIX_A, _MIX_B = _U(0xBF58476D1CE4E5B9), _U(0x94D049BB133111EB)
_BASE = 0x9E3779B97F4A7C15
_SPACE = np.zeros(256, bool)
_SPACE[[9, 10, 11, 12, 13, 32]] = True


def mix64(x: np.ndarray) -> np.ndarray:
    """Finaliser that spreads every input bit over the 64-bit result."""
    x = (x ^ (x >> _U(30))) * _MIX_A
    x = (x ^ (x >> _U(27))) * _MIX_B
    return x ^ (x >> _U(31))


def utf8(column: pa.Array) -> tuple[np.ndarray, np.ndarray]:
    """Bytes of all texts, end to end, and the offset of each; null counts as empty. No copy, unless there are nulls."""
    if isinstance(column, pa.ChunkedArray):
        column = column.combine_chunks()
    if not pa.types.is_large_string(column.type) and not pa.types.is_string(column.type):
        column = column.cast(pa.large_string())
    if column.null_count:
        column = column.fill_null("")
    n, kind = len(column), np.int64 if pa.types.is_large_string(column.type) else np.int32
    offsets = np.frombuffer(column.buffers()[1], kind)[column.offset : column.offset + n + 1].astype(np.int64) if n else np.zeros(1, np.int64)
    data = column.buffers()[2]
    raw = np.frombuffer(data, np.uint8) if data is not None and data.size else np.zeros(0, np.uint8)
    return raw[offsets[0] : offsets[-1]], offsets - offsets[0]


def pieces(batches: Iterator[pa.RecordBatch], column: str, max_bytes: int = 1 << 20) -> Iterator[pa.RecordBatch]:
    """Cut batches so that each holds about ``max_bytes`` of text, or one row."""
    for batch in batches:
        _, offsets = utf8(batch.column(batch.schema.get_field_index(column)))
        start = 0
        while start < batch.num_rows:
            stop = max(start + 1, int(np.searchsorted(offsets, offsets[start] + max_bytes, "right")) - 1)
            yield batch.slice(start, stop - start)
            start = stop


def _powers(n: int, base: int) -> np.ndarray:
    out = np.full(n, base, _U)
    out[:1] = 1
    return np.cumprod(out, dtype=_U)


class _PowerCache:
    def __init__(self) -> None:
        self.up = self.down = np.zeros(0, _U)

    def get(self, n: int) -> tuple[np.ndarray, np.ndarray]:
        if len(self.up) < n:
            size = max(n, 1 << 16)
            self.up, self.down = _powers(size, _BASE), _powers(size, pow(_BASE, -1, 1 << 64))
        return self.up[:n], self.down[:n]


_POWERS = _PowerCache()


def prefix_hash(raw: np.ndarray) -> np.ndarray:
    """Running polynomial sums modulo 2**64; entry i covers the first i bytes."""
    up, _ = _POWERS.get(len(raw) + 1)
    out = np.zeros(len(raw) + 1, _U)
    np.cumsum((raw.astype(_U) + _U(1)) * up[: len(raw)], out=out[1:])
    return out


def span_hash(sums: np.ndarray, start: np.ndarray, stop: np.ndarray) -> np.ndarray:
    """Mixed hash of each byte span, the same wherever the span stands."""
    _, down = _POWERS.get(len(sums))
    return mix64((sums[stop] - sums[start]) * down[start] + (stop - start).astype(_U) * _MIX_B)


def words(raw: np.ndarray, offsets: np.ndarray) -> tuple[np.ndarray, np.ndarray, np.ndarray]:
    """Start and stop byte of every word, and the index of each text's first word."""
    inner = ~_SPACE[raw]
    first = np.zeros(len(raw) + 1, bool)
    first[offsets] = True
    first = first[:-1]
    before = np.concatenate([[False], inner[:-1]])[: len(raw)]
    starts = np.flatnonzero(inner & (~before | first))
    after = np.concatenate([inner[1:], [False]])[: len(raw)]
    ends_text = np.zeros(len(raw) + 1, bool)
    ends_text[offsets] = True
    stops = np.flatnonzero(inner & (~after | ends_text[1:])) + 1
    return starts, stops, np.searchsorted(starts, offsets)


def shingles(raw: np.ndarray, offsets: np.ndarray, width: int = 5, ramp: bool = False) -> tuple[np.ndarray, np.ndarray]:
    """Hashes of all shingles, with the index of each text's first one.

    With ``ramp`` a text also has the shorter runs that begin it, so that a text
    of n words has n shingles whatever n is.
    """
    starts, stops, first = words(raw, offsets)
    n_words = np.diff(first)
    own = span_hash(prefix_hash(raw), starts, stops)
    keep = n_words if ramp else np.where(n_words == 0, 0, np.maximum(n_words - width + 1, 1))
    index = np.concatenate([[0], np.cumsum(keep)])
    text = np.repeat(np.arange(len(keep)), keep)
    rank = np.arange(index[-1]) - index[text]
    out = np.zeros(index[-1], _U)
    for j in range(width):  # the word j places after the shingle's first one
        place = rank - width + 1 + j if ramp else rank + j
        here = (place >= 0) & (place < n_words[text])
        word = np.zeros(len(out), _U)
        word[here] = own[first[text[here]] + place[here]]
        out = mix64(out * _U(0xD6E8FEB86659FD93) + word)
    return out, index


def distinct(values: np.ndarray, index: np.ndarray) -> tuple[np.ndarray, np.ndarray, np.ndarray]:
    """Each text's different values in ascending order, how often each comes, and the new index."""
    text = np.repeat(np.arange(len(index) - 1), np.diff(index))
    order = np.lexsort((values, text))
    v, t = values[order], text[order]
    new = np.ones(len(v), bool)
    new[1:] = (v[1:] != v[:-1]) | (t[1:] != t[:-1])
    at = np.flatnonzero(new)
    return v[at], np.diff(np.concatenate([at, [len(v)]])), np.searchsorted(t[at], np.arange(len(index)))
