"""SimHash near-duplicates by the generalised pigeonhole principle.

Fingerprints: 64 bits, each the majority over the XXH64 values of a text's word shingles. Links: at most `radius`
differing bits. The 64 bits are grouped into m parts, correlated bits together, and part i gets a threshold t_i with
sum(t_i) = radius - m + 1; a linked pair then differs in at most t_i bits in at least one part, whatever the data. m
and the thresholds minimise an estimate of keys plus candidates: a bounded sample of fingerprints gives the share of
pairs within t bits in each part, and dynamic programming over the parts allocates the thresholds.

Probing: a fingerprint gets a key for each choice of t_i bits of part i to leave out (two values within t_i bits agree
on one of those); rows that share a key are candidates and are verified on all 64 bits. Equal fingerprints are merged
first. The rows of a key with more than BLOCK get further keys from their other bits, again by the pigeonhole principle;
what has more than BLOCK even then is cut into blocks that meet in pairs. Each group of candidates gives only links that
connect it, never all pairs.
"""

from __future__ import annotations

import itertools
import math
from collections.abc import Callable, Iterator

import numpy as np
import pyarrow as pa
import xxhash
from pyspark.sql import DataFrame
from pyspark.sql import functions as F

from .common import lean, small, written
from .components import components

#: Rows of one key that meet in one task at a time; fingerprints that the estimates look at (both documented bounds).
BLOCK, SAMPLE = 2048, 2000


def fingerprint(text: bytes, k: int = 3, seed: int = 42) -> int:
    """The fingerprint of UTF-8 text: A-Z lower-cased, words between ASCII white space, k-word shingles with repeats."""
    words = text.lower().split()
    if not words:
        return 0
    joined = b" ".join(words)
    if len(words) < k:
        values = [xxhash.xxh64_intdigest(joined, seed)]
    else:
        ends = np.cumsum(np.fromiter(map(len, words), np.int64, len(words)) + 1) - 1
        starts = np.concatenate([[0], ends[:-1] + 1])[: len(words) - k + 1]
        digest = xxhash.xxh64_intdigest
        values = [digest(joined[a:b], seed) for a, b in zip(starts.tolist(), ends[k - 1 :].tolist(), strict=True)]
    h = np.array(values, np.uint64)
    count = np.zeros(64, np.int64)
    for i in range(0, len(h), 8192):
        count += np.unpackbits(h[i : i + 8192].view(np.uint8).reshape(-1, 8), axis=1, bitorder="little").sum(axis=0, dtype=np.int64)
    return int(np.packbits(2 * count > len(h), bitorder="little").view(np.uint64)[0])


def fingerprints(docs: DataFrame, k: int = 3) -> DataFrame:
    """(doc_id, fp): fp as a signed 64-bit number. Null and empty texts get 0."""
    schema = docs.select("doc_id").schema.add("fp", "long")
    ids = pa.int64() if docs.schema["doc_id"].dataType.simpleString() == "bigint" else None

    def run(batches: Iterator[pa.RecordBatch]) -> Iterator[pa.RecordBatch]:
        for batch in batches:
            texts = batch.column("text").cast(pa.binary())
            fps = np.array([fingerprint(t.as_py() or b"", k) for t in texts], np.uint64).view(np.int64)
            own = batch.column("doc_id") if ids is None else batch.column("doc_id").cast(ids)
            yield pa.RecordBatch.from_arrays([own, pa.array(fps)], names=["doc_id", "fp"])

    return docs.select("doc_id", F.col("text").cast("string").alias("text")).mapInArrow(lean(run), schema)


# --- the plan: parts, thresholds ---------------------------------------------------------------------------------


def group_bits(sample: np.ndarray, m: int, rng: np.random.Generator | None = None) -> list[list[int]]:
    """m parts of nearly equal width; each starts from a free bit and takes the free bits most correlated with it.
    sample: fingerprints, or a row of 64-bit words for each. rng: starts in any order and takes from any half of the free
    bits, for another grouping of the same bits."""
    bits = np.unpackbits(np.ascontiguousarray(sample).view(np.uint8).reshape(len(sample), -1), axis=1, bitorder="little").astype(float)
    spread = bits - bits.mean(axis=0)
    norm = np.sqrt((spread**2).sum(axis=0)) + 1e-9
    near = np.abs(spread.T @ spread) / norm[:, None] / norm[None, :]
    n = bits.shape[1]
    free, out = list(range(n)) if rng is None else rng.permutation(n).tolist(), []
    for i in range(m):
        width = n // m + (i < n % m)
        part = [free.pop(0)]
        among = free if rng is None else free[: max(width - 1, len(free) // 2)]
        while len(part) < width:
            part.append(among.pop(int(np.argmax(near[np.ix_(among, part)].sum(axis=1)))))
        if rng is not None:
            free = rng.permutation([b for b in free if b not in part]).tolist()
        out.append(sorted(part))
    return out


def take(fps: np.ndarray, part: list[int]) -> np.ndarray:
    """The part's bits, packed. fps: fingerprints, or a row of 64-bit words for each."""
    words = fps.reshape(len(fps), -1)
    out = np.zeros(len(fps), np.uint64)
    for j, b in enumerate(part):
        out |= ((words[:, b // 64] >> np.uint64(b % 64)) & np.uint64(1)) << np.uint64(j)
    return out


def costs(sample: np.ndarray, parts: list[list[int]], n: int, most: int, weight: float = 0.2, counted: np.ndarray | None = None) -> list[list[float]]:
    """For each part the estimated cost of each threshold from -1 to `most`, for n distinct fingerprints. weight: the cost
    of a candidate beside that of a key; counted: which pairs of the sample count (default: all)."""
    cost = []
    for part in parts:
        v = take(sample, part)
        apart = np.bitwise_count(v[:, None] ^ v[None, :])
        if counted is not None:
            apart = np.where(counted, apart, np.uint8(255))
        np.fill_diagonal(apart, 255)
        row, w, pairs = [0.0], len(part), max(1, len(v) * (len(v) - 1))
        for t in range(most + 1):
            share = (apart <= t).sum() / pairs + sum(math.comb(w, i) for i in range(t + 1)) / 2.0**w
            row.append(n * math.comb(w, t) + weight * n * n * share / 2)  # a key is shuffled, a candidate only compared
        cost.append(row)
    return cost


def allocate(cost: list[list[float]], total: int) -> list[int]:
    """Thresholds, -1 or more each, that sum to `total` with the least cost; cost[i][t + 1] is that of t in part i."""
    best: dict[int, tuple[float, list[int]]] = {0: (0.0, [])}
    for row in cost:
        new: dict[int, tuple[float, list[int]]] = {}
        for at, (c, chosen) in best.items():
            for t in range(-1, len(row) - 1):
                if (key := at + t) not in new or c + row[t + 1] < new[key][0]:
                    new[key] = (c + row[t + 1], [*chosen, t])
        best = new
    return best[total][1]


def plan(sample: np.ndarray, n: int, radius: int = 3) -> list[tuple[list[int], int]]:
    """[(bits, threshold)] of the parts in use, for n distinct fingerprints of which `sample` is a sample."""
    found: tuple[float, list[tuple[list[int], int]]] | None = None
    for m in range(2, radius + 2):
        parts = group_bits(sample, m)
        cost = costs(sample[:SAMPLE], parts, n, radius)
        chosen = allocate(cost, radius - m + 1)
        total = sum(row[t + 1] for row, t in zip(cost, chosen, strict=True))
        if found is None or total < found[0]:
            found = total, [(p, t) for p, t in zip(parts, chosen, strict=True) if t >= 0]
    return found[1]


# --- keys and candidates -----------------------------------------------------------------------------------------


def keys_of(fps: np.ndarray, parts: list[tuple[list[int], int]]) -> Iterator[np.ndarray]:
    """For each key that all fingerprints get, the array of its values."""
    for i, (part, t) in enumerate(parts):
        v = take(fps, part)
        for j, out in enumerate(itertools.combinations(range(len(part)), t)):
            mask = np.uint64((1 << len(part)) - 1 - sum(1 << b for b in out))
            yield (v & mask) | np.uint64(i << 60 | j << 40)


def _near(a: np.ndarray, b: np.ndarray, radius: int) -> np.ndarray:
    return np.bitwise_count(a ^ b).sum(axis=-1, dtype=np.int32) <= radius


def _roots(a: np.ndarray, radius: int) -> tuple[np.ndarray, np.ndarray]:
    """Links that connect the rows of one group as all pairs within `radius` would; compares in slices."""
    root = np.arange(len(a))
    left, right = [], []
    for lo in range(0, len(a), 256):
        near = _near(a[lo : lo + 256, None], a[None, :], radius)
        for i in range(near.shape[0]):
            r = np.unique(root[np.flatnonzero(near[i, : lo + i + 1])])
            if len(r) > 1:
                left += [int(r[0])] * (len(r) - 1)
                right += r[1:].tolist()
                root[np.isin(root, r[1:])] = r[0]
    return np.array(left, np.int64), np.array(right, np.int64)


def linked(key: np.ndarray, node: np.ndarray, fp: np.ndarray, radius: int) -> tuple[np.ndarray, np.ndarray]:
    """Links among nodes that are sorted by key: small groups at once, by distance in the order; larger ones by slices.

    fp: a row of 64-bit words for each node.
    """
    cuts = np.flatnonzero(np.concatenate([[True], key[1:] != key[:-1]]))
    size = np.diff(np.concatenate([cuts, [len(key)]]))
    few = np.repeat(size, size) <= 24
    out_a, out_b = [np.zeros(0, np.int64)], [np.zeros(0, np.int64)]
    for d in range(1, 24):
        i = np.flatnonzero((key[d:] == key[:-d]) & few[d:])
        if not len(i):
            break
        i = i[_near(fp[i], fp[i + d], radius)]
        out_a.append(node[i])
        out_b.append(node[i + d])
    for at in np.flatnonzero(size > 24):
        own = slice(cuts[at], cuts[at] + size[at])
        x, y = _roots(fp[own], radius)
        out_a.append(node[own][x])
        out_b.append(node[own][y])
    return np.concatenate(out_a), np.concatenate(out_b)


def connect(keyed: DataFrame, words: list[str], radius: int, find: Callable = linked, narrow: Callable[[], F.Column] | None = None) -> DataFrame:
    """(a, b) links between the nodes of rows (key, node, words...) that share a key; heavy keys meet block by block.
    find: as linked(), gives the links among rows in order of their keys. narrow: further keys for the rows of a heavy
    key, of which linked rows share one; only what's still heavy under them meets in blocks."""

    def heavy(rows: DataFrame) -> tuple[DataFrame, int]:
        found = written(rows.groupBy("key").count().where(F.col("count") > BLOCK), "large-keys")
        return found, found.count()

    large, n_large = heavy(keyed)
    if n_large and narrow is not None:
        wide = keyed.join(small(large.select("key"), n_large), "key", "left_semi")
        keyed = keyed.join(small(large.select("key"), n_large), "key", "left_anti").unionByName(wide.withColumn("key", F.explode(narrow())))
        large, n_large = heavy(keyed)
    if n_large:
        blocks = F.ceil(F.col("count") / BLOCK).cast("int")
        cut = keyed.join(small(large.select("key", blocks.alias("n")), n_large), "key", "left")
        cut = cut.withColumn("own", F.pmod(F.xxhash64(F.lit("block"), "node"), F.col("n")).cast("int"))
        cut = cut.withColumn("other", F.explode(F.when(F.col("n").isNull(), F.array(F.lit(0))).otherwise(F.sequence(F.lit(0), F.col("n") - 1))))
        sub = F.when(F.col("n").isNull(), F.lit(0)).otherwise(F.least("own", "other") * F.col("n") + F.greatest("own", "other"))
        keyed = cut.select(F.xxhash64("key", sub).alias("key"), "node", *words)  # a clash only adds candidates

    def verify(batches: Iterator[pa.RecordBatch]) -> Iterator[pa.RecordBatch]:
        key, node, fp = np.zeros(0, np.int64), np.zeros(0, np.int64), np.zeros((0, len(words)), np.uint64)
        for batch in itertools.chain(batches, [None]):
            if batch is not None:
                cols = [c.to_numpy(zero_copy_only=False).astype(np.int64) for c in batch.columns]
                key, node = np.concatenate([key, cols[0]]), np.concatenate([node, cols[1]])
                fp = np.concatenate([fp, np.stack(cols[2:], axis=1).view(np.uint64)])
            whole = len(key) if batch is None else int(np.searchsorted(key, key[-1])) if len(key) else 0
            if whole:
                a, b = find(key[:whole], node[:whole], fp[:whole], radius)
                yield pa.RecordBatch.from_arrays([pa.array(a), pa.array(b)], names=["a", "b"])
                key, node, fp = key[whole:], node[whole:], fp[whole:]

    return keyed.repartition("key").sortWithinPartitions("key").select("key", "node", *words).mapInArrow(lean(verify), "a long, b long").distinct()


def links(distinct: DataFrame, n: int, radius: int = 3) -> DataFrame:
    """(a, b): links between distinct fingerprints that connect them as all links within `radius` would."""
    sample = distinct.orderBy(F.xxhash64(F.lit("sample"), "fp")).limit(2 * SAMPLE).toPandas()["fp"].to_numpy(np.int64).view(np.uint64)
    parts = plan(sample, n, radius) if len(sample) else [(list(range(32)), 1), (list(range(32, 64)), radius - 2)]

    def spread(batches: Iterator[pa.RecordBatch]) -> Iterator[pa.RecordBatch]:
        for batch in batches:
            fp = batch.column(0).to_numpy(zero_copy_only=False).astype(np.int64).view(np.uint64)
            for k in keys_of(fp, parts):
                yield pa.RecordBatch.from_arrays([pa.array(k.view(np.int64)), pa.array(fp.view(np.int64))], names=["key", "fp"])

    keyed = distinct.select("fp").mapInArrow(spread, "key long, fp long")
    return connect(keyed.select("key", F.col("fp").alias("node"), "fp"), ["fp"], radius, narrow=lambda: narrower(parts, radius))


def narrower(parts: list[tuple[list[int], int]], radius: int) -> F.Column:
    """Further keys under a key: the bits outside of its part, in radius + 1 lots. Linked rows agree on one of them."""
    lots = []
    for part, _ in parts:
        rest = [b for b in range(64) if b not in part]
        masks = [sum(1 << b for b in rest[i :: radius + 1]) for i in range(radius + 1)]
        lots.append(F.array(*[F.lit(m - 2**64 if m >= 2**63 else m) for m in masks]))
    own = F.element_at(F.array(*lots), (F.shiftrightunsigned("key", 60) + 1).cast("int"))
    return F.transform(own, lambda m, i: F.xxhash64(F.col("key"), i, F.col("fp").bitwiseAND(m)))


def near_duplicates(prints: DataFrame, radius: int = 3) -> DataFrame:
    """(fp, component_id): for each distinct fingerprint the smallest doc_id that links reach. prints: (doc_id, fp), written."""
    distinct = written(prints.groupBy("fp").agg(F.min("doc_id").alias("first")), "distinct-fps")
    root = components(links(distinct, distinct.count(), radius))
    placed = distinct.join(root.withColumnRenamed("node", "fp"), "fp", "left").withColumn("root", F.coalesce("root", "fp"))
    placed = written(placed, "roots")
    least = written(placed.groupBy("root").agg(F.min("first").alias("component_id")), "least-ids")
    return written(placed.join(least, "root").select("fp", "component_id"), "fp-components")


def classes(docs: DataFrame, k: int = 3, radius: int = 3) -> DataFrame:
    """(doc_id, fingerprint, component_id) for every row. Repeated rows keep a row each; null ids come out null."""
    prints = written(fingerprints(docs, k), "fingerprints")
    found = near_duplicates(prints, radius)
    return prints.join(found, "fp").select("doc_id", F.lower(F.lpad(F.hex("fp"), 16, "0")).alias("fingerprint"), "component_id")
