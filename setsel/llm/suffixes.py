"""Suffix-array dedup: removes every byte of a `span`-byte passage that also starts earlier in the corpus.

Order is by doc_id, then by the text's hash, then by place in the text. A passage is judged on the input, not on what is left; passages never
cross documents. The corpus is cut so that each shard can be sorted alone and nothing is lost:

1. Texts are cut into segments of windows with a common anchor (see anchors). Segments of one anchor and equal bytes
   are copies: all but the first are removed, within each batch and then in the shuffle, which only gets the first. An
   anchor with more than WIDE different segments in one batch is spread over the buckets by its segments' names, and
   what is left of it counts as contested.
2. Anchors with different segments are contested: near copies, ends of shared passages. Their bytes are fetched and go,
   by anchor, to shards. Each is sorted by external induced sorting (see induced); neighbours in suffix order that share
   `span` bytes give the windows that start earlier elsewhere. Text, types, seeds and queues of a shard are files beyond
   `memory` bytes each.
3. An anchor with more than HOT contested segments (a line that very many documents hold in different surroundings)
   would meet in one shard. Its segments are split into their windows instead, each named by 128 bits of hash; repeats go
   within a batch first, then every window's later places are told apart in a sorted stream, without holding a group.

Null and empty texts have no bytes. Texts shorter than `span` lose nothing. Null ids come first. A document is a doc_id and
a text (by 64 bits of hash): equal rows each get the result that one of them would have alone, and don't remove each
other; differing texts under one id, or under null, are documents of their own. An empty table gives no rows. Other
columns are kept by clean() and not read by report().
"""

from __future__ import annotations

import hashlib
import itertools
from collections.abc import Iterator

import numpy as np
import pyarrow as pa
import xxhash
import zstandard
from pyspark.sql import Column, DataFrame
from pyspark.sql import functions as F

from .anchors import SPAN, segments
from .common import lean, n_bytes, small, written
from .induced import IN_MEMORY, PADDING, spill_file, suffix_groups

#: Input bytes for each bucket of anchors, contested bytes for each suffix shard: sizes of tasks, not limits.
BUCKET_BYTES, SHARD_BYTES = 24 << 20, 6 << 20
#: Different segments of one anchor in a batch above which they are spread over buckets, contested segments of one anchor
#: above which they are split by window; either way gives the same result.
WIDE, HOT = 64, 2048
#: What a blob that is shuffled to a bucket holds: segments, ranges to remove, spread segments, anchors that are spread.
SEGMENTS, RANGES, SPREAD, ANCHORS = range(4)
NULL_ID = -(2**63)

_RECORD = [("anchor", np.uint64), ("name", np.uint64), ("doc", np.int64), ("t", np.int64), ("lo", np.int32), ("hi", np.int32)]


def _packed(cols: dict[str, np.ndarray]) -> bytes:
    return zstandard.ZstdCompressor(level=1).compress(b"".join(np.ascontiguousarray(cols[k], t).tobytes() for k, t in _RECORD))


def _unpacked(blob: bytes) -> dict[str, np.ndarray]:
    raw, out, at = zstandard.ZstdDecompressor().decompress(blob), {}, 0
    n = len(raw) // sum(np.dtype(t).itemsize for _, t in _RECORD)
    for k, t in _RECORD:
        out[k] = np.frombuffer(raw, t, n, at)
        at += n * np.dtype(t).itemsize
    return out


def _sorted(cols: dict[str, np.ndarray]) -> tuple[dict[str, np.ndarray], np.ndarray]:
    """By anchor, name and place; and which are the first of their anchor and name."""
    o = np.lexsort((cols["lo"], cols["t"], cols["doc"], cols["name"], cols["anchor"]))
    cols = {k: v[o] for k, v in cols.items()}
    first = np.concatenate([[True], (cols["anchor"][1:] != cols["anchor"][:-1]) | (cols["name"][1:] != cols["name"][:-1])])[: len(o)]
    return cols, first


def _elsewhere(cols: dict[str, np.ndarray], first: np.ndarray) -> np.ndarray:
    """Which sorted rows repeat the first of their anchor and name in another place than its own."""
    at = np.maximum.accumulate(np.where(first, np.arange(len(first)), 0))
    return (cols["doc"] != cols["doc"][at]) | (cols["t"] != cols["t"][at]) | (cols["lo"] != cols["lo"][at])


def _flags(doc: np.ndarray, t: np.ndarray, lo: np.ndarray, hi: np.ndarray, anchor: np.ndarray | None = None) -> pa.RecordBatch:
    """Rows of (doc, t, lo, hi, anchor); t: hash of the text; anchor is null for windows to remove. Touching ranges are merged."""
    if anchor is None and len(doc):
        o = np.lexsort((lo, t, doc))
        doc, t, lo, hi = doc[o], t[o], lo[o], hi[o]
        new = np.concatenate([[True], (doc[1:] != doc[:-1]) | (t[1:] != t[:-1]) | (lo[1:] > hi[:-1] + 1)])
        at = np.flatnonzero(new)
        doc, t, lo, hi = doc[at], t[at], lo[at], np.maximum.reduceat(hi, at)
    kinds = pa.nulls(len(doc), pa.int64()) if anchor is None else pa.array(anchor.view(np.int64))
    return pa.RecordBatch.from_arrays([pa.array(doc, pa.int64()), pa.array(t, pa.int64()), pa.array(lo, pa.int32()), pa.array(hi, pa.int32()), kinds], names=["doc", "t", "lo", "hi", "anchor"])


def _by_name(bucket: np.ndarray, which: np.ndarray) -> Iterator[tuple[int, np.ndarray]]:
    """Each bucket with its rows, of those that are asked for."""
    at = np.flatnonzero(which)
    at = at[np.argsort(bucket[at], kind="stable")]
    for own in np.split(at, np.flatnonzero(np.diff(bucket[at].astype(np.int64))) + 1) if len(at) else ():
        yield int(bucket[own[0]]), own


def _scan(buckets: int, span: int, wide: int):
    def run(batches: Iterator[pa.RecordBatch]) -> Iterator[pa.RecordBatch]:
        for batch in batches:
            found = [(*segments(text, span), d, t) for d, t, text in zip(batch.column(0).to_pylist(), batch.column(1).to_pylist(), batch.column(2).cast(pa.binary()).to_pylist(), strict=True)]
            found = [x for x in found if len(x[0])]
            if not found:
                continue
            cols = {k: np.concatenate([x[i] for x in found]) for i, k in enumerate(("anchor", "name", "lo", "hi"))}
            cols |= {k: np.repeat(np.array([x[i] for x in found], np.int64), [len(x[0]) for x in found]) for i, k in ((4, "doc"), (5, "t"))}
            cols, first = _sorted(cols)
            gone = _elsewhere(cols, first)
            copies = _flags(cols["doc"][gone], cols["t"][gone], cols["lo"][gone], cols["hi"][gone])
            own = {k: v[first] for k, v in cols.items()}
            names, many = np.unique(own["anchor"], return_counts=True)
            spread = np.isin(own["anchor"], names[many > wide])
            bucket = (np.where(spread, own["name"], own["anchor"]) >> np.uint64(20)) % np.uint64(buckets)
            sent = [(k, SPREAD if far else SEGMENTS, _packed({c: v[at] for c, v in own.items()})) for far in (False, True) for k, at in _by_name(bucket, spread == far)]
            marks = names[many > wide]
            sent += [(k, ANCHORS, marks[at].tobytes()) for k, at in _by_name((marks >> np.uint64(20)) % np.uint64(buckets), np.ones(len(marks), bool))]
            if copies.num_rows:
                sink = pa.BufferOutputStream()
                with pa.ipc.new_stream(sink, copies.schema) as out:
                    out.write_batch(copies)
                sent.append((int(cols["anchor"][0] % np.uint64(buckets)), RANGES, zstandard.ZstdCompressor(level=1).compress(sink.getvalue().to_pybytes())))
            yield pa.RecordBatch.from_arrays([pa.array(c, t) for c, t in zip(zip(*sent, strict=True), (pa.int32(), pa.int32(), pa.binary()), strict=True)], names=["bucket", "kind", "blob"])

    return run


def _by_bucket(batches: Iterator[pa.RecordBatch]) -> Iterator[tuple[int, list[dict]]]:
    """The rows of each bucket of a partition that is sorted by bucket."""
    rows = (row for batch in batches for row in batch.to_pylist())
    for bucket, own in itertools.groupby(rows, key=lambda r: r["bucket"]):
        yield bucket, own


def _resolve(batches: Iterator[pa.RecordBatch]) -> Iterator[pa.RecordBatch]:
    for _, rows in _by_bucket(batches):
        parts: dict[int, list[dict[str, np.ndarray]]] = {SEGMENTS: [], SPREAD: []}
        marks: set[bytes] = set()
        for row in rows:
            if row["kind"] == RANGES:
                yield from pa.ipc.open_stream(zstandard.ZstdDecompressor().decompress(row["blob"]))
            elif row["kind"] == ANCHORS:
                marks.add(row["blob"])
            else:
                parts[row["kind"]].append(_unpacked(row["blob"]))
        spread = np.unique(np.frombuffer(b"".join(marks), np.uint64))
        for kind, own in parts.items():
            if not own:
                continue
            cols, first = _sorted({k: np.concatenate([p[k] for p in own]) for k, _ in _RECORD})
            if (gone := _elsewhere(cols, first)).any():
                yield _flags(cols["doc"][gone], cols["t"][gone], cols["lo"][gone], cols["hi"][gone])
            one = {k: v[first] for k, v in cols.items()}
            equal = one["anchor"][1:] == one["anchor"][:-1]
            contested = np.concatenate([[False], equal]) | np.concatenate([equal, [False]]) | np.isin(one["anchor"], spread) | (kind == SPREAD)
            if contested.any():
                yield _flags(one["doc"][contested], one["t"][contested], one["lo"][contested], one["hi"][contested], one["anchor"][contested])


_PIECES = [("bucket", pa.int32()), ("anchor", pa.int64()), ("second", pa.int64()), ("doc", pa.int64()), ("t", pa.int64()), ("lo", pa.int32()), ("hi", pa.int32()), ("piece", pa.binary())]


def _windows(found: list[tuple[int, int, int, bytes]], shards: int, span: int) -> Iterator[pa.RecordBatch]:
    """Hot segments (doc, t, lo, bytes) by window, in buckets below 0: the batch's first place of each window under its hash
    (anchor, second), and ranges (lo, hi) of the places that the batch itself shows to be later ones, under no hash."""
    digests = np.frombuffer(b"".join(xxhash.xxh3_128_digest(piece[i : i + span]) for *_, piece in found for i in range(len(piece) - span + 1)), "<i8").reshape(-1, 2)
    many = [len(piece) - span + 1 for *_, piece in found]
    doc, t = (np.repeat(np.array([x[i] for x in found], np.int64), many) for i in (0, 1))
    lo = np.concatenate([np.arange(a, a + n, dtype=np.int32) for (_, _, a, _), n in zip(found, many, strict=True)])
    o = np.lexsort((lo, t, doc, digests[:, 1], digests[:, 0]))
    digests, doc, t, lo = digests[o], doc[o], t[o], lo[o]
    first = np.concatenate([[True], (digests[1:] != digests[:-1]).any(axis=1)])
    own = digests[first]
    gone = _elsewhere({"doc": doc, "t": t, "lo": lo}, first)
    later = _flags(doc[gone], t[gone], lo[gone], lo[gone])
    for key, second, d, own_t, a, to in (
        (own[:, 0], pa.array(own[:, 1]), doc[first], t[first], lo[first], lo[first]),
        (later.column(0).to_numpy() * 31 + later.column(2).to_numpy(), pa.nulls(later.num_rows, pa.int64()), *later.columns[:4]),
    ):
        cols = [pa.array((-1 - key % shards).astype(np.int32)), pa.array(key), second, pa.array(d), pa.array(own_t), pa.array(a), pa.array(to), pa.nulls(len(key), pa.binary())]
        yield pa.RecordBatch.from_arrays(cols, names=[n for n, _ in _PIECES])


def _fetch(shards: int, span: int):
    """Texts with their contested segments -> (bucket, anchor, second, doc, t, lo, hi, bytes). Hot segments come as
    _windows() gives them; the others without a hash, so that a shard is in the order of the corpus."""

    def run(batches: Iterator[pa.RecordBatch]) -> Iterator[pa.RecordBatch]:
        for batch in batches:
            out, hot = [], []
            for doc, t, text, wants in zip(batch.column(0).to_pylist(), batch.column(1).to_pylist(), batch.column(2).cast(pa.binary()).to_pylist(), batch.column(3).to_pylist(), strict=True):
                for w in wants:
                    lo, hi = w["lo"], w["hi"]
                    piece = text[lo : hi + span]
                    if w["hot"]:
                        hot.append((doc, t, lo, piece))
                    else:
                        out.append(((w["anchor"] >> 8) % shards, None, None, doc, t, lo, hi, piece))
            if out:
                yield pa.RecordBatch.from_arrays([pa.array(c, t) for c, (_, t) in zip(zip(*out, strict=True), _PIECES, strict=True)], names=[n for n, _ in _PIECES])
            if hot:
                yield from _windows(hot, shards, span)

    return run


def _later(batch: pa.RecordBatch, last: tuple | None) -> tuple[pa.RecordBatch, tuple | None]:
    """Of rows of _windows() in order of hash and place: ranges to remove, and the last hash and place."""
    known = batch.column(2).is_valid().to_numpy(zero_copy_only=False)
    key, second, doc, t, lo, at = (batch.column(i).fill_null(0).to_numpy() for i in (1, 2, 3, 4, 5, 6))
    again = np.zeros(len(key), bool)
    again[1:] = (key[1:] == key[:-1]) & (second[1:] == second[:-1]) & known[:-1] & ((doc[1:] != doc[:-1]) | (t[1:] != t[:-1]) | (lo[1:] != lo[:-1]))
    again[0] = last is not None and (int(key[0]), int(second[0])) == last[:2] and (int(doc[0]), int(t[0]), int(lo[0])) != last[2:]
    gone = again | ~known
    return _flags(doc[gone], t[gone], lo[gone], at[gone]), (int(key[-1]), int(second[-1]), int(doc[-1]), int(t[-1]), int(lo[-1])) if known[-1] else None


class Shard:
    """The pieces of one shard, in the order of the corpus; their text goes to a file beyond `memory` bytes."""

    def __init__(self, span: int, memory: int):
        self.span, self.memory = span, memory
        self.places: list[tuple[np.ndarray, ...]] = []  # doc, t, lo, bytes of each piece
        self.held, self.size, self.file, self.last = [], 0, None, None

    def add(self, batch: pa.RecordBatch) -> None:
        """Pieces (doc, t, lo, bytes) that follow; one that repeated rows bring again is left out."""
        doc, t, lo = (batch.column(i).to_numpy() for i in (3, 4, 5))
        new = np.concatenate([[(int(doc[0]), int(t[0]), int(lo[0])) != self.last], (doc[1:] != doc[:-1]) | (t[1:] != t[:-1]) | (lo[1:] != lo[:-1])])
        self.last = int(doc[-1]), int(t[-1]), int(lo[-1])
        pieces = batch.column(7).filter(pa.array(new)).to_pylist()
        if not pieces:
            return
        size = np.fromiter(map(len, pieces), np.int64, len(pieces))
        text = np.ones(int(size.sum()) + len(pieces), np.uint8)
        text[np.arange(len(text) - len(pieces)) + np.repeat(np.arange(len(pieces)), size)] = np.frombuffer(b"".join(pieces), np.uint8) + 2
        self.places.append((doc[new], t[new], lo[new].astype(np.int64), size))
        self.held.append(text)
        self.size += len(text)
        if sum(map(len, self.held)) > self.memory:
            self.write()

    def write(self) -> None:
        self.file = self.file or spill_file()
        for x in self.held:
            self.file.write(x.tobytes())
        self.held = []

    def sorted(self) -> Iterator[pa.RecordBatch]:
        """Windows that start earlier elsewhere."""
        if sum(len(x[0]) for x in self.places) < 2:  # the windows of one segment differ
            return
        doc, t, lo, size = (np.concatenate(x) for x in zip(*self.places, strict=True))
        self.held.append(np.zeros(1 + PADDING, np.uint8))
        if self.file is not None:
            self.write()
            self.file.flush()
        text = np.concatenate(self.held) if self.file is None else np.memmap(self.file, np.uint8, "r", shape=(self.size + 1 + PADDING,))
        starts = np.concatenate([[0], np.cumsum(size + 1)[:-1]])

        def valid(at: np.ndarray) -> np.ndarray:
            i = np.searchsorted(starts, at, side="right") - 1
            return at - starts[i] <= size[i] - self.span

        for found in suffix_groups(text, self.size + 1, self.span, valid, self.memory):
            if len(found):
                i = np.searchsorted(starts, found, side="right") - 1
                p = found - starts[i] + lo[i]
                yield _flags(doc[i], t[i], p, p)


def _shards(span: int, memory: int):
    def run(batches: Iterator[pa.RecordBatch]) -> Iterator[pa.RecordBatch]:
        shard, name, last = None, None, None
        for batch in batches:  # sorted by bucket: split anchors come first
            bucket = batch.column(0).to_numpy()
            n = int((bucket < 0).sum())
            if n:
                flags, last = _later(batch.slice(0, n), last)
                yield flags
            cuts = np.flatnonzero(np.concatenate([[True], np.diff(bucket[n:]) != 0, [True]])).tolist() if n < len(bucket) else []
            for a, b in itertools.pairwise(cuts):
                if bucket[n + a] != name:
                    yield from shard.sorted() if shard else ()
                    shard, name = Shard(span, memory), bucket[n + a]
                shard.add(batch.slice(n + a, b - a))
        yield from shard.sorted() if shard else ()

    return run


def _key() -> list[Column]:
    """doc and t: the id and a hash of the text, which name a document."""
    return [F.coalesce(F.col("doc_id").cast("long"), F.lit(NULL_ID)).alias("doc"), F.xxhash64(F.coalesce("text", F.lit(""))).alias("t")]


def removals(docs: DataFrame, span: int = SPAN, memory: int = IN_MEMORY) -> DataFrame:
    """(doc, t, ranges): for each document that loses bytes, ranges (lo, hi) of windows' starts that are to go."""
    spark = docs.sparkSession
    texts = docs.select(*_key(), F.coalesce("text", F.lit("")).alias("text"))
    total = texts.agg(F.coalesce(F.sum(n_bytes(F.col("text"))), F.lit(0))).first()[0]
    flag = "doc long, t long, lo int, hi int, anchor long"
    buckets = 1 + total // BUCKET_BYTES
    parts = max(buckets, int(spark.conf.get("spark.sql.shuffle.partitions")))
    records = texts.mapInArrow(lean(_scan(parts, span, WIDE)), "bucket int, kind int, blob binary")
    flags = written(records.repartition(parts, "bucket").sortWithinPartitions("bucket").mapInArrow(lean(_resolve), flag), "flags")
    contested = flags.where("anchor is not null")
    size = contested.agg(F.coalesce(F.sum(F.col("hi") - F.col("lo") + span), F.lit(0))).first()[0]
    shards = max(1 + size // SHARD_BYTES, parts)
    hot = written(contested.groupBy("anchor").count().where(F.col("count") > HOT).select("anchor", F.lit(True).alias("hot")), "hot-anchors")
    marked = contested.join(small(hot, hot.count()), "anchor", "left").withColumn("hot", F.coalesce("hot", F.lit(False)))
    wants = marked.groupBy("doc", "t").agg(F.collect_list(F.struct("lo", "hi", "anchor", "hot")).alias("wants"))
    pieces = texts.join(wants.hint("shuffle_hash"), ["doc", "t"]).select("doc", "t", "text", "wants").mapInArrow(lean(_fetch(shards, span)), "bucket int, anchor long, second long, doc long, t long, lo int, hi int, piece binary")
    sifted = written(pieces.repartition(shards, "bucket").sortWithinPartitions("bucket", "anchor", "second", "doc", "t", "lo").mapInArrow(lean(_shards(span, memory)), flag), "sifted")
    gone = flags.where("anchor is null").unionByName(sifted)
    return gone.groupBy("doc", "t").agg(F.collect_list(F.struct("lo", "hi")).alias("ranges"))


def runs(ranges: list[dict] | None, span: int) -> list[tuple[int, int]]:
    """Maximal removed runs of bytes (start, end) of window ranges."""
    out: list[list[int]] = []
    for lo, hi in sorted((r["lo"], r["hi"]) for r in ranges or ()):
        if out and lo <= out[-1][1]:
            out[-1][1] = max(out[-1][1], hi + span)
        else:
            out.append([lo, hi + span])
    return [(a, b) for a, b in out]


def _joined(docs: DataFrame, span: int, memory: int) -> DataFrame:
    gone = removals(docs, span, memory).hint("shuffle_hash")
    keys = ["__doc", "__t"]
    return docs.select("*", *[c.alias(k) for c, k in zip(_key(), keys, strict=True)]).join(gone.toDF(*keys, "__ranges"), keys, "left").drop(*keys)


def report(docs: DataFrame, span: int = SPAN, memory: int = IN_MEMORY) -> DataFrame:
    """(doc_id, n_bytes, n_removed, n_spans, kept_sha256) for every row."""
    schema = docs.select("doc_id").schema
    for name, kind in (("n_bytes", "long"), ("n_removed", "long"), ("n_spans", "long"), ("kept_sha256", "string")):
        schema = schema.add(name, kind)

    def run(batches: Iterator[pa.RecordBatch]) -> Iterator[pa.RecordBatch]:
        for batch in batches:
            out = []
            for text, ranges in zip(batch.column(1).cast(pa.binary()).to_pylist(), batch.column(2).to_pylist(), strict=True):
                text = text or b""
                cut = [(a, min(b, len(text))) for a, b in runs(ranges, span) if a < len(text)]
                sha, at = hashlib.sha256(), 0
                for a, b in cut:
                    sha.update(text[at:a])
                    at = b
                sha.update(text[at:])
                out.append((len(text), sum(b - a for a, b in cut), len(cut), sha.hexdigest()))
            cols = list(zip(*out, strict=True)) or [(), (), (), ()]
            yield pa.RecordBatch.from_arrays([batch.column(0), *(pa.array(c, t) for c, t in zip(cols, (pa.int64(), pa.int64(), pa.int64(), pa.string()), strict=True))], names=schema.names)

    return _joined(docs.select("doc_id", "text"), span, memory).select("doc_id", "text", "__ranges").mapInArrow(lean(run), schema)


def kept_text(text: bytes, ranges: list[dict] | None, span: int = SPAN) -> bytes:
    """The text without its removed runs; a character is kept unless all its bytes go."""
    out, at = [], 0
    for a, b in runs(ranges, span):
        b = min(b, len(text))
        while a < b and text[a] & 0xC0 == 0x80:
            a += 1
        while b < len(text) and a < b and text[b] & 0xC0 == 0x80:
            b -= 1
        out.append(text[at:a])
        at = max(at, b)
    return b"".join([*out, text[at:]])


def clean(docs: DataFrame, span: int = SPAN, memory: int = IN_MEMORY) -> DataFrame:
    """The input with `text` cut (null stays null); all other columns as they are."""
    names = docs.columns
    at = names.index("text")

    def run(batches: Iterator[pa.RecordBatch]) -> Iterator[pa.RecordBatch]:
        for batch in batches:
            cut = [None if t is None else kept_text(t, r, span).decode("utf-8", "replace") for t, r in zip(batch.column(at).cast(pa.binary()).to_pylist(), batch.column(len(names)).to_pylist(), strict=True)]
            cols = list(batch.columns[: len(names)])
            cols[at] = pa.array(cut, pa.string())
            yield pa.RecordBatch.from_arrays(cols, names=names)

    return _joined(docs, span, memory).select(*[F.col(f"`{c}`") for c in names], "__ranges").mapInArrow(lean(run), docs.schema)
