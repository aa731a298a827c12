"""External induced sorting of suffixes with common-prefix values, in bounded memory.

Suffixes are S or L type (smaller or larger than their successor); an S suffix after an L one is a seed. Seeds are dealt
to buckets by their first byte; a bucket is split by further bytes until it fits into memory, and sorted eight bytes at
a time, recursing only into groups that still tie, up to DEPTH bytes. All other suffixes follow by induction: a scan in
suffix order pushes each suffix's predecessor into the priority queue of its first byte. The queues are monotone (what is
pushed never precedes what has been popped), so each priority is a FIFO; the chunks of (suffix, common prefix with the
one before it) go to disk beyond a memory limit. Common prefixes are carried along: two suffixes induced from u and v
share one byte more than the least value between u and v in the scan.

Nothing of the text's size has to be in memory: the text, its types and runs, the seeds, and the queues are files beyond
the limit, and the sorted suffixes are consumed in a stream. The files are unlinked and lie where Spark's own spills do;
a lost task loses nothing that another needs.

The order is exact up to DEPTH bytes, which is all that matches of SPAN <= DEPTH - 4 bytes need.
"""

from __future__ import annotations

import os
import tempfile
from collections import deque
from collections.abc import Callable, Iterator

import numpy as np

DEPTH = 112
#: Bytes that a text needs behind its end.
PADDING = DEPTH + 8
#: Bytes of queue chunks, or of one array over the text, that stay in memory.
IN_MEMORY = 32 << 20
_FAR = np.int32(1 << 20)


def spill_file():
    """An unlinked file in the folder of Spark's own spills."""
    return tempfile.TemporaryFile(dir=(os.environ.get("SPARK_LOCAL_DIRS") or "").split(",")[0] or None)


def scratch(n: int, dtype: type, memory: int) -> np.ndarray:
    """An array over the text, in a file if it is large."""
    if n * np.dtype(dtype).itemsize <= memory:
        return np.zeros(n, dtype)
    return np.memmap(spill_file(), dtype=dtype, shape=(n,))


class Queues:
    """A monotone priority queue on disk: a FIFO of (suffix, common prefix) for each of 256 priorities."""

    def __init__(self, memory: int) -> None:
        self.chunks: list[deque] = [deque() for _ in range(256)]
        self.memory, self.held, self.file, self.end = memory, 0, None, 0
        self.ever = np.zeros(256, bool)
        self.least = np.full(256, _FAR, np.int32)  # of the scan's values since the last push

    def push(self, c: int, at: np.ndarray, lcp: np.ndarray) -> None:
        self.chunks[c].append((at, lcp))
        self.held += at.nbytes + lcp.nbytes
        if self.held > self.memory:
            self.spill()

    def spill(self) -> None:
        self.file = self.file or spill_file()
        self.file.seek(self.end)
        for chunks in self.chunks:
            for i, (at, lcp) in enumerate(chunks):
                if isinstance(at, np.ndarray):
                    self.file.write(at.tobytes())
                    self.file.write(lcp.tobytes())
                    chunks[i] = (self.end, len(at))
                    self.end += at.nbytes + lcp.nbytes
        self.held = 0

    def _load(self, chunk: tuple) -> tuple[np.ndarray, np.ndarray]:
        at, lcp = chunk
        if isinstance(at, np.ndarray):
            self.held -= at.nbytes + lcp.nbytes
            return at, lcp
        self.file.seek(at)
        return np.frombuffer(self.file.read(8 * lcp), np.int64), np.frombuffer(self.file.read(4 * lcp), np.int32)

    def take(self, c: int, most: int, back: bool = False) -> tuple[np.ndarray, np.ndarray]:
        """About `most` entries of a priority from the front, or from the back, in order; none if it's empty."""
        parts, n, chunks = [], 0, self.chunks[c]
        while chunks and n < most:
            parts.append(self._load(chunks.pop() if back else chunks.popleft()))
            n += len(parts[-1][0])
        if not parts:
            return np.zeros(0, np.int64), np.zeros(0, np.int32)
        return tuple(np.concatenate(x) for x in zip(*(parts[::-1] if back else parts), strict=True))

    def scan(self, at: np.ndarray, lcp: np.ndarray, text: np.ndarray, wanted: np.ndarray) -> None:
        """Pushes the wanted predecessors of a batch. lcp[0]: with what was scanned before."""
        if not len(at):
            return
        own = np.flatnonzero(wanted)
        first = text[at[own] - 1]
        before = self.least.copy()
        self.least = np.minimum(self.least, lcp.min())
        if not len(own):
            return
        order = np.argsort(first, kind="stable")
        cuts = np.flatnonzero(np.concatenate([[True], np.diff(first[order].astype(np.int16)) != 0, [True]]))
        for a, b in zip(cuts[:-1].tolist(), cuts[1:].tolist(), strict=True):
            o = own[order[a:b]]
            c = int(first[order[a]])
            new = np.zeros(len(o), np.int32)
            if len(o) > 1:
                new[1:] = np.minimum.reduceat(lcp[: o[-1] + 1], o[:-1] + 1) + 1
            if self.ever[c]:
                new[0] = min(int(before[c]), int(lcp[: o[0] + 1].min())) + 1
            self.ever[c] = True
            self.least[c] = lcp[o[-1] + 1 :].min() if o[-1] + 1 < len(lcp) else _FAR
            self.push(c, at[o] - 1, new)


def _types(text: np.ndarray, n: int, memory: int, step: int) -> tuple[np.ndarray, np.ndarray]:
    """(whether each suffix is of S type, the length of the run of equal bytes from it), from the right in pieces."""
    is_s, length = scratch(n, np.bool_, memory), scratch(n, np.int32, memory)
    is_s[n - 1], length[n - 1] = True, 1
    for hi in range(n - 1, 0, -step):
        lo = max(0, hi - step)
        t, here = text[lo : hi + 1], np.arange(hi - lo)
        turn = np.minimum.accumulate(np.where(t[:-1] != t[1:], here, hi - lo)[::-1])[::-1]  # the run's last place
        inside, at = turn < hi - lo, np.minimum(turn, hi - lo - 1)
        is_s[lo:hi] = np.where(inside, t[at] < t[at + 1], is_s[hi])
        length[lo:hi] = np.where(inside, turn - here + 1, hi - lo - here + int(length[hi]))
    return is_s, length


def _dealt(text: np.ndarray, is_s: np.ndarray, n: int, memory: int, step: int) -> tuple[np.ndarray, np.ndarray]:
    """(seeds by their first byte, the bounds of each byte's bucket)."""
    def found() -> Iterator[np.ndarray]:
        for lo in range(1, n, step):
            hi = min(n, lo + step)
            yield np.flatnonzero(is_s[lo:hi] & ~is_s[lo - 1 : hi - 1]) + lo

    count = np.zeros(256, np.int64)
    for at in found():
        count += np.bincount(text[at], minlength=256)
    bounds = np.concatenate([[0], np.cumsum(count)])
    seeds, filled = scratch(max(1, int(bounds[-1])), np.int64, memory), bounds[:-1].copy()
    for at in found():
        c = text[at]
        o = np.argsort(c, kind="stable")
        many = np.bincount(c, minlength=256)
        ends = np.cumsum(many)
        for x in np.flatnonzero(many).tolist():
            seeds[filled[x] : filled[x] + many[x]] = at[o[ends[x] - many[x] : ends[x]]]
        filled += many
    return seeds, bounds


def sorted_seeds(text: np.ndarray, pos: np.ndarray, depth: int, room: int) -> Iterator[tuple[np.ndarray, np.ndarray]]:
    """Seeds that agree on `depth` bytes in order of their first DEPTH, in parts, and each one's common prefix with the
    one before (DEPTH where all agree; 0 for the first of all)."""
    if len(pos) <= room or depth >= DEPTH:
        yield _sorted(text, pos, depth)
        return
    c = text[pos + depth]
    o = np.argsort(c, kind="stable")
    cuts = np.flatnonzero(np.concatenate([[True], np.diff(c[o].astype(np.int16)) != 0, [True]])).tolist()
    for a, b in zip(cuts[:-1], cuts[1:], strict=True):
        new = a > 0
        for at, lcp in sorted_seeds(text, pos[o[a:b]], depth + 1, room):
            if new:
                lcp[0], new = depth, False
            yield at, lcp


def _sorted(text: np.ndarray, pos: np.ndarray, depth: int) -> tuple[np.ndarray, np.ndarray]:
    lanes = np.ndarray((len(text) - 7,), ">u8", text, strides=(1,))
    pos = np.array(pos)
    lcp = np.full(len(pos), DEPTH, np.int32)
    lcp[:1] = 0
    slots, group = np.arange(len(pos)), np.zeros(len(pos), np.int64)
    for at in range(depth, DEPTH, 8):
        if len(slots) < 2:
            break
        key = lanes[pos[slots] + at].astype(np.uint64)
        o = np.lexsort((key, group))
        pos[slots] = pos[slots[o]]
        key, group = key[o], group[o]
        same = group[1:] == group[:-1]
        apart = same & (key[1:] != key[:-1])
        x = (key[1:] ^ key[:-1])[apart]
        lcp[slots[1:][apart]] = np.minimum(DEPTH, at + sum((x < (np.uint64(1) << np.uint64(8 * b))).astype(np.int32) for b in range(1, 8)))
        fresh = np.concatenate([[True], ~same | apart])
        name = np.cumsum(fresh)
        tied = np.bincount(name)[name] > 1
        slots, group = slots[tied], name[tied]
    return pos, lcp


class Groups:
    """Of each group of neighbours in suffix order that share `span` bytes, the valid places but the first in the text."""

    def __init__(self, span: int, valid: Callable[[np.ndarray], np.ndarray]):
        self.span, self.valid, self.first = span, valid, None

    def feed(self, at: np.ndarray, share: np.ndarray) -> np.ndarray:
        """The places that are told to be later ones by a further part of the order. The first of an open group is held."""
        group = np.cumsum(share < self.span)
        last = int(group[-1])
        own = self.valid(at)
        at, group = at[own], group[own]
        held = np.zeros(0, np.int64) if self.first is None else np.array([self.first])
        at, group = np.concatenate([held, at]), np.concatenate([np.zeros(len(held), np.int64), group])
        o = np.lexsort((at, group))
        at, group = at[o], group[o]
        again = np.concatenate([[False], group[1:] == group[:-1]])[: len(at)]
        open_ = at[~again & (group == last)]
        self.first = int(open_[0]) if len(open_) else None
        return at[again]


def suffix_groups(text: np.ndarray, n: int, span: int, valid: Callable[[np.ndarray], np.ndarray], memory: int = IN_MEMORY) -> Iterator[np.ndarray]:
    """Places whose first `span` bytes also start at a smaller valid place, in no order.

    text: n bytes of 2 and more, with 1 between pieces and a last 0, and PADDING zeros. valid: which of some places have
    `span` bytes in their own piece.
    """
    step = max(16, memory // 64)
    is_s, length = _types(text, n, memory, step)
    seeds, bounds = _dealt(text, is_s, n, memory, step)
    larges, done = Queues(memory), Queues(memory)
    for c in range(256):
        last = -1
        while True:  # a round for each repetition of the byte, and each part that fits into memory
            at, lcp = larges.take(c, step)
            if not len(at):
                break
            done.push(c, at, lcp)
            last = int(at[-1])
            larges.scan(at, lcp, text, (at > 0) & ~is_s[at - 1])
        for at, lcp in sorted_seeds(text, seeds[bounds[c] : bounds[c + 1]], 1, step) if bounds[c] < bounds[c + 1] else ():
            if last is not None:
                lcp[0], last = min(int(length[last]), int(length[at[0]])) if last >= 0 else 0, None
            larges.scan(at, lcp, text, (at > 0) & ~is_s[at - 1])
        # the next byte's first suffix shares nothing with this one's last
        larges.least[:] = 0
    smalls = Queues(memory)
    for c in range(255, 0, -1):
        groups, last = Groups(span, valid), -1
        while True:
            at, lcp = smalls.take(c, step)
            if not len(at):
                break
            yield groups.feed(at, lcp)
            last = int(at[-1])
            smalls.scan(at, lcp, text, (at > 0) & is_s[at - 1])
        after = None
        while True:
            at, lcp = done.take(c, step, back=True)
            if not len(at):
                break
            down = at[::-1]
            if after is None:
                after = min(int(length[last]), int(length[down[0]])) if last >= 0 else 0
            share = np.concatenate([[after], lcp[1:][::-1]]).astype(np.int32)
            after = int(lcp[0])
            yield groups.feed(down, share)
            smalls.scan(down, share, text, (down > 0) & is_s[down - 1])
        smalls.least[:] = 0
