"""Content-defined anchors: which windows of a text can match elsewhere, told without comparing texts.

Every window of `span` bytes contains span - gram + 1 grams; its anchor is the leftmost gram with the least hash. Equal
windows have equal anchors at equal offsets, so windows can only match if their anchors do. Neighbouring windows mostly
share their anchor: a run of them is a segment, text[lo : hi + span] where lo..hi are the windows' starts.
"""

from __future__ import annotations

import numpy as np
import xxhash

SPAN, GRAM = 100, 24
_PIECE = 1 << 20


def gram_hashes(raw: np.ndarray) -> np.ndarray:
    """64-bit hashes of all grams of 24 bytes."""
    n = len(raw) - GRAM + 1
    data = np.ascontiguousarray(raw)
    lanes = [np.ndarray((n,), "<u8", data, offset=o, strides=(1,)) for o in (0, 8, 16)]
    h = lanes[0] * np.uint64(0x9E3779B185EBCA87)
    h ^= h >> np.uint64(29)
    h = (h + lanes[1]) * np.uint64(0xC2B2AE3D27D4EB4F)
    h ^= h >> np.uint64(31)
    h = (h + lanes[2]) * np.uint64(0x165667B19E3779F9)
    h ^= h >> np.uint64(32)
    return h


def _piece(raw: np.ndarray, span: int) -> tuple[np.ndarray, np.ndarray, np.ndarray]:
    h = gram_hashes(raw)
    wide = span - GRAM + 1
    low = np.uint64((1 << 21) - 1)
    m = (h & ~low) | np.arange(len(h), dtype=np.uint64)  # on equal hashes the leftmost has the least value
    have = 1
    while 2 * have <= wide:
        m = np.minimum(m[: len(m) - have], m[have:])
        have *= 2
    if wide > have:
        m = np.minimum(m[: len(m) - (wide - have)], m[wide - have :])
    at = (m & low).astype(np.int64)
    lo = np.flatnonzero(np.concatenate([[True], at[1:] != at[:-1]]))
    hi = np.concatenate([lo[1:], [len(at)]]) - 1
    return h[at[lo]], lo, hi


def segments(text: bytes, span: int = SPAN) -> tuple[np.ndarray, np.ndarray, np.ndarray, np.ndarray]:
    """(anchor, slice hash, lo, hi) of each segment of a text; nothing for texts shorter than `span`."""
    if len(text) < span:
        none = np.zeros(0, np.int64)
        return none.astype(np.uint64), none.astype(np.uint64), none, none
    raw = np.frombuffer(text, np.uint8)
    found = []
    for start in range(0, len(raw) - span + 1, _PIECE):  # windows that start in a piece
        anchor, lo, hi = _piece(raw[start : start + _PIECE + span - 1], span)
        found.append((anchor, lo + start, hi + start))
    anchor, lo, hi = (np.concatenate(x) for x in zip(*found, strict=True))
    digest = xxhash.xxh3_64_intdigest
    names = np.array([digest(text[a:b]) for a, b in zip(lo.tolist(), (hi + span).tolist(), strict=True)], np.uint64)
    return anchor, names, lo, hi
