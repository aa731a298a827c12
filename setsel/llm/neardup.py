"""Near-duplicate removal for the pipeline: wide SimHash over five-word shingles, similarity 0.8 or more.

Nodes are distinct sets of shingles, named by 64 bits of hash over the set; rows with equal sets share a node. Two nodes
are linked if the exact Jaccard similarity of their sets is 0.8 or more. Fingerprints only give candidates: a Jaccard
similarity of 0.8 is a cosine of 0.89, at which 15 % of a SimHash's bits differ, so the fingerprint has 256 bits and a
candidate may differ in RADIUS of them: that share and four deviations. The sizes of the sets must allow 0.8 too.

Candidates by the generalised pigeonhole principle, planned with the functions of op9: the bits are grouped into m parts,
correlated bits together, and dynamic programming over the parts gives each a threshold, by costs from a sample. A
fingerprint gets a key for each choice of as many bits of a part to leave out as its threshold says; rows that share a key
are compared. A grouping whose thresholds sum to r - m + 1 finds every pair within r bits, whatever the data. Beyond that
there are as many further groupings as a pair at similarity 0.8 needs to be found with probability RECALL; the chance that
a grouping misses a pair is counted exactly for each number of differing bits. m and r are those of the least total cost.

Candidates are verified in two rounds, so that a large group of near copies doesn't make all its pairs. First each row's
nearest under its key, and its nearest among those before it. Then every candidate pair whose ends aren't connected yet:
the rows that have such pairs come together with their sets, once for each key, and are compared where they meet, each
pair under the first key that both share; only links that connect leave the task. So each candidate pair is either
verified or already connected by verified links, and what is shuffled grows with the rows, not with their pairs. Where
the sets of one key are more than SETS shingles, blocks of them meet in pairs. The second round only looks at rows that
the first has found a candidate for: the others have none.

The number of keys grows with the table. Rows meet under AT_ONCE keys at a time, whose shuffle is gone before the next
keys begin, so the disk that candidates need is in proportion to the rows.

Of each group of linked rows the one with the smallest doc_id stays (null first, then by the text's hash); the others go,
whatever ids they have. Texts without words have the empty set and are one group. Rows that share a doc_id are rows of
their own: only copies of id and text count as one.
"""

from __future__ import annotations

import functools
import itertools
import math
from collections.abc import Callable, Iterator

import numpy as np
import pyarrow as pa
import xxhash
from pyspark.sql import Column, DataFrame
from pyspark.sql import functions as F

from .common import lean, passing, small, written
from .components import components
from .simhash import SAMPLE, allocate, connect, costs, group_bits

#: Least similarity as a fraction, so that it is decided on whole numbers.
LEAST, OF = 4, 5
BITS, SHINGLE, SIMILARITY, RECALL = 256, 5, LEAST / OF, 0.998
#: Share of differing bits at that similarity for sets of equal size, and the bits allowed: that share, four deviations.
SHARE = math.acos(2 * SIMILARITY / (1 + SIMILARITY)) / math.pi
RADIUS = round(BITS * SHARE + math.sqrt(BITS * SHARE * (1 - SHARE)) * 4)
WORDS = ["w0", "w1", "w2", "w3"]
ROW = ["doc", "t0", "t1"]
NULL_ID = -(2**63)
#: Shingles of the sets that meet in one place at a time, about.
SETS = 1 << 21
#: Keys of a fingerprint that are shuffled at a time.
AT_ONCE = 32
#: Of the plan: the largest threshold of a part, the most groupings and keys of a fingerprint, and the cost of a candidate
#: beside that of a key, which is a row of nine numbers here.
MOST, GROUPINGS, KEYS, WEIGHT = 2, 64, 1000, 0.05
_NEVER, _PART = BITS + 1, 12

_SALT = np.array([0x9E3779B97F4A7C15, 0xD1B54A32D192ED03, 0x8CB92BA72F3D8DD7, 0xABC98388FB8FAC03], np.uint64)


def shingles(text: bytes, k: int = SHINGLE) -> np.ndarray:
    """Sorted 64-bit hashes of the distinct k-word shingles (A-Z lower-cased); of a shorter text, all its words."""
    words = text.lower().split()
    if not words:
        return np.zeros(0, np.uint64)
    joined = b" ".join(words)
    if len(words) < k:
        return np.array([xxhash.xxh64_intdigest(joined)], np.uint64)
    ends = np.cumsum(np.fromiter(map(len, words), np.int64, len(words)) + 1) - 1
    starts = np.concatenate([[0], ends[:-1] + 1])[: len(words) - k + 1]
    digest = xxhash.xxh64_intdigest
    return np.unique(np.array([digest(joined[a:b]) for a, b in zip(starts.tolist(), ends[k - 1 :].tolist(), strict=True)], np.uint64))


def name(h: np.ndarray) -> int:
    """The node of a set of shingles."""
    return int(np.uint64(xxhash.xxh64_intdigest(h.tobytes())).astype(np.int64))


def fingerprint(h: np.ndarray) -> np.ndarray:
    """Four 64-bit words: majority bits over a set of shingles."""
    if not len(h):
        return np.zeros(4, np.uint64)
    count = np.zeros(BITS, np.int64)
    for i in range(0, len(h), 4096):
        x = h[i : i + 4096, None] + _SALT
        x = (x ^ (x >> np.uint64(30))) * np.uint64(0xBF58476D1CE4E5B9)
        x = (x ^ (x >> np.uint64(27))) * np.uint64(0x94D049BB133111EB)
        x ^= x >> np.uint64(31)
        count += np.unpackbits(x.view(np.uint8).reshape(len(x), 32), axis=1, bitorder="little").sum(axis=0, dtype=np.int64)
    return np.packbits(2 * count > len(h), bitorder="little").view(np.uint64)


def _rows(docs: DataFrame) -> list[Column]:
    """doc, t0 and t1: the id and 128 bits of hash of the text, which name a row."""
    text = F.coalesce("text", F.lit(""))
    return [F.coalesce(F.col("doc_id").cast("long"), F.lit(NULL_ID)).alias("doc"), F.xxhash64(text).alias("t0"), F.xxhash64(F.lit("text"), text).alias("t1")]


def fingerprints(docs: DataFrame) -> DataFrame:
    """(doc, t0, t1, node, size, w0..w3) for every row; size of the set of shingles."""
    given = docs.select(*_rows(docs), F.coalesce("text", F.lit("")).alias("text"))

    def run(batches: Iterator[pa.RecordBatch]) -> Iterator[pa.RecordBatch]:
        for batch in batches:
            nodes, sizes, prints = [], [], []
            for t in batch.column(3).cast(pa.binary()):
                h = shingles(t.as_py())
                nodes.append(name(h))
                sizes.append(len(h))
                prints.append(fingerprint(h))
            fp = np.array(prints, np.uint64).reshape(-1, 4).view(np.int64)
            yield pa.RecordBatch.from_arrays([*batch.columns[:3], pa.array(nodes, pa.int64()), pa.array(sizes, pa.int64()), *(pa.array(fp[:, i]) for i in range(4))], names=[*ROW, "node", "size", *WORDS])

    return given.mapInArrow(lean(run), ", ".join(f"{c} long" for c in [*ROW, "node", "size", *WORDS]))


def _missed(grouping: list[tuple[list[int], int]]) -> np.ndarray:
    """By number of differing bits, the share of pairs that differ in more bits than its threshold in every part."""
    ways = np.ones(1)
    for part, t in grouping:
        ways = np.convolve(ways, [math.comb(len(part), j) if j > t else 0.0 for j in range(len(part) + 1)])
    return ways / np.array([float(math.comb(BITS, d)) for d in range(BITS + 1)])


def _found(missed: np.ndarray) -> float:
    """The chance that a pair at the similarity lies within RADIUS and isn't missed."""
    return sum(math.comb(BITS, d) * SHARE**d * (1 - SHARE) ** (BITS - d) * (1 - missed[d]) for d in range(RADIUS + 1))


def plan(n: int, sample: np.ndarray) -> list[list[tuple[list[int], int]]]:
    """The groupings, each as [(bits, threshold)] of all its parts, for n distinct fingerprints."""
    few = sample[: SAMPLE // 2]
    idle = sum(np.bitwise_count(w[:, None] ^ w[None, :]).astype(np.int32) for w in few.T) > RADIUS  # the others are wanted
    priced = lambda parts: costs(few, parts, n, MOST, WEIGHT, idle)
    middle = min(29, max(9, round(math.log2(max(2, n))) - 3))
    best: tuple[float, int, int] | None = None
    for m in sorted({BITS // w for w in range(middle - 3, middle + 4)}):
        parts = group_bits(sample, m)
        cost = priced(parts)
        for total in range(-8, 7):
            thresholds = allocate(cost, total)
            missed = _missed(list(zip(parts, thresholds, strict=True)))
            times = next((k for k in range(1, GROUPINGS + 1) if _found(missed**k) >= RECALL), None)
            keys = sum(math.comb(len(p), t) for p, t in zip(parts, thresholds, strict=True) if t >= 0)
            if times is None or times * keys > KEYS:
                continue
            at = times * sum(row[t + 1] for row, t in zip(cost, thresholds, strict=True))
            if best is None or at < best[0]:
                best = at, m, total
    if best is None:
        raise RuntimeError(f"no plan within {KEYS} keys reaches a recall of {RECALL} for {n} fingerprints")
    out, missed, rng = [], np.ones(BITS + 1), np.random.default_rng(3)
    while _found(missed) < RECALL:
        parts = group_bits(sample, best[1], rng if out else None)
        out.append(list(zip(parts, allocate(priced(parts), best[2]), strict=True)))
        missed = missed * _missed(out[-1])
    return out


def parts(n: int, sample: np.ndarray) -> list[np.ndarray]:
    """The bits of each key that all fingerprints get: a part but for as many bits as its threshold."""
    out = []
    for part, t in itertools.chain.from_iterable(plan(n, sample)):
        if t >= 0:
            out += [np.array([b for b in part if b not in without]) for without in itertools.combinations(part, t)]
    return out


def _apart(row: np.ndarray, i: np.ndarray, j: np.ndarray, radius: int) -> np.ndarray:
    """Differing bits of candidates among rows of (words, size, group, ...), _NEVER for what can't be one."""
    n, group = row[:, 4].astype(np.int64), row[:, 5]
    bits = np.bitwise_count(row[i, :4] ^ row[j, :4]).sum(axis=-1, dtype=np.int32)
    ok = (bits <= radius) & (group[i] != group[j]) & (OF * np.minimum(n[i], n[j]) >= LEAST * np.maximum(n[i], n[j]))
    return np.where(ok, bits, _NEVER)


def _pairs(key: np.ndarray, row: np.ndarray, radius: int) -> Iterator[tuple[np.ndarray, np.ndarray, np.ndarray]]:
    """(i, j, bits) of the candidates among rows in order of their keys, in parts."""
    cuts = np.flatnonzero(np.concatenate([[True], key[1:] != key[:-1]]))
    size = np.diff(np.concatenate([cuts, [len(key)]]))
    few = np.repeat(size, size) <= 24
    for d in range(1, 24):
        i = np.flatnonzero((key[d:] == key[:-d]) & few[d:])
        if not len(i):
            break
        bits = _apart(row, i, i + d, radius)
        yield i[bits < _NEVER], i[bits < _NEVER] + d, bits[bits < _NEVER]
    for c in np.flatnonzero(size > 24):
        own = np.arange(cuts[c], cuts[c] + size[c])
        if (row[own, 5] == row[own[0], 5]).all():
            continue
        for lo in range(0, len(own), 256):
            i = own[lo : lo + 256]
            bits = _apart(row, i[:, None], own[None, : lo + 256], radius)
            x, y = np.nonzero((bits < _NEVER) & (own[None, : lo + 256] < i[:, None]))
            yield own[y], i[x], bits[x, y]


def _nearest(key: np.ndarray, node: np.ndarray, row: np.ndarray, radius: int) -> tuple[np.ndarray, np.ndarray]:
    """Each row's nearest candidate under its key, and its nearest among those before it."""
    o = np.lexsort((node, key))
    key, node, row = key[o], node[o], row[o]
    best, who = np.full((2, len(key)), _NEVER, np.int32), np.zeros((2, len(key)), np.int64)
    for i, j, bits in _pairs(key, row, radius):
        for k, at, to in ((0, j, i), (1, j, i), (1, i, j)):
            first = np.lexsort((to, bits, at))
            first = first[np.concatenate([[True], at[first][1:] != at[first][:-1]])] if len(first) else first
            better = first[bits[first] < best[k, at[first]]]
            best[k, at[better]], who[k, at[better]] = bits[better], to[better]
    k, at = np.nonzero(best < _NEVER)
    a, b = node[at], node[who[k, at]]
    return np.minimum(a, b), np.maximum(a, b)


def _first_shared(row: np.ndarray, i: np.ndarray, j: np.ndarray, masks: np.ndarray) -> np.ndarray:
    """Whether the part under which a pair meets (the rows' seventh column) is the first that both share."""
    x, part = row[i, :4] ^ row[j, :4], row[i, 6].astype(np.int64)
    out = np.ones(len(i), bool)
    for q in range(int(part.max(initial=0))):
        out &= (part <= q) | ((x & masks[q]) != 0).any(axis=1)
    return out


def _unsettled(masks: np.ndarray):
    """The rows that have candidates in no group of theirs, as (name of the key and its part, node)."""

    def find(key: np.ndarray, node: np.ndarray, row: np.ndarray, radius: int) -> tuple[np.ndarray, np.ndarray]:
        hit = np.zeros(len(key), bool)
        for i, j, _ in _pairs(key, row, radius):
            own = _first_shared(row, i, j, masks)
            hit[i[own]] = hit[j[own]] = True
        return (key[hit] << _PART) | row[hit, 6].astype(np.int64), node[hit]

    return find


def candidates(grouped: DataFrame, chosen: list[np.ndarray], find: Callable) -> DataFrame:
    """(a, b) as `find` gives them among the rows (node, w0..w3, size, group) that share a part, in turns of AT_ONCE parts
    at most."""
    rest = ["node", *WORDS, "size", "group"]

    def spread(own: range):
        def run(batches: Iterator[pa.RecordBatch]) -> Iterator[pa.RecordBatch]:
            for batch in batches:
                fp = np.stack([c.to_numpy(zero_copy_only=False) for c in batch.columns[1:5]], axis=1)
                bits = np.unpackbits(np.ascontiguousarray(fp).view(np.uint8).reshape(len(fp), 32), axis=1, bitorder="little")
                for i in own:
                    key = bits[:, chosen[i]].astype(np.int64) @ (np.int64(1) << np.arange(len(chosen[i]), dtype=np.int64)) + (i << 32)
                    yield pa.RecordBatch.from_arrays([pa.array(key), *batch.columns, pa.array(np.full(len(key), i, np.int64))], names=["key", *rest, "part"])

        return run

    def turn(own: range) -> DataFrame:
        keyed = grouped.select(*rest).mapInArrow(lean(spread(own)), ", ".join(f"{c} long" for c in ["key", *rest, "part"]))
        return connect(keyed, [*rest[1:], "part"], RADIUS, find)

    turns = max(1, -(-len(chosen) // AT_ONCE))
    cuts = [len(chosen) * i // turns for i in range(turns + 1)]
    if turns == 1:
        return turn(range(len(chosen)))
    return functools.reduce(DataFrame.unionByName, [written(turn(range(a, b)), "wide-turn") for a, b in itertools.pairwise(cuts)]).distinct()


def sets_of(nodes: DataFrame, distinct: DataFrame, docs: DataFrame) -> DataFrame:
    """(node, set): the shingles of given nodes, from one text of each."""
    wanted = written(distinct.join(nodes, "node").select("node", "t0"), "wide-wanted")
    texts = docs.select(F.xxhash64(F.coalesce("text", F.lit(""))).alias("t0"), F.coalesce("text", F.lit("")).alias("text"))

    def run(batches: Iterator[pa.RecordBatch]) -> Iterator[pa.RecordBatch]:
        seen: set[int] = set()
        for batch in batches:
            nodes, sets = [], []
            for node, text in zip(batch.column(0).to_pylist(), batch.column(1).cast(pa.binary()), strict=True):
                if node not in seen and name(h := shingles(text.as_py())) == node:
                    seen.add(node)
                    nodes.append(node)
                    sets.append(h.view(np.int64))
            if nodes:
                cuts = np.concatenate([[0], np.cumsum([len(x) for x in sets])]).astype(np.int32)
                yield pa.RecordBatch.from_arrays([pa.array(nodes, pa.int64()), pa.ListArray.from_arrays(pa.array(cuts), pa.array(np.concatenate(sets)))], names=["node", "set"])

    found = texts.join(small(wanted, wanted.count()), "t0").select("node", "text").distinct()  # a text is smaller than its set
    return written(found.mapInArrow(lean(run), "node long, set array<long>"), "wide-sets")


def verified(pairs: DataFrame, distinct: DataFrame, docs: DataFrame) -> DataFrame:
    """The pairs (a, b) whose sets of shingles have an exact Jaccard similarity of SIMILARITY or more."""
    sets = sets_of(pairs.select(F.col("a").alias("node")).unionByName(pairs.select(F.col("b").alias("node"))).distinct(), distinct, docs)
    both = pairs.join(sets.select(F.col("node").alias("a"), F.col("set").alias("x")), "a").join(sets.select(F.col("node").alias("b"), F.col("set").alias("y")), "b")
    return both.where((LEAST + OF) * F.size(F.array_intersect("x", "y")) >= LEAST * (F.size("x") + F.size("y"))).select("a", "b")


def _links(row: np.ndarray, values: np.ndarray, starts: np.ndarray, masks: np.ndarray) -> Iterator[tuple[int, int]]:
    """Verified links between the groups of rows of one part that connect them; sets: values from each start on."""
    parts = [(i[own], j[own]) for i, j, _ in _pairs(np.zeros(len(row)), row, RADIUS) for own in (_first_shared(row, i, j, masks),)]
    i, j = (np.concatenate(x) for x in zip(*parts, strict=True)) if parts else (np.zeros(0, int),) * 2
    if not len(i):
        return
    o = np.argsort(j, kind="stable")
    i, j = i[o], j[o]
    code = np.unique(values, return_inverse=True)[1]
    n, group = np.diff(np.concatenate([starts, [len(values)]])), row[:, 5].view(np.int64)
    root: dict[int, int] = {}

    def find(g: int) -> int:
        while (up := root.get(g, g)) != g:
            g = up
        return g

    mark = np.zeros(int(code.max(initial=0)) + 1, np.int32)
    for own in np.split(np.arange(len(j)), np.flatnonzero(np.diff(j)) + 1):
        at, to = int(j[own[0]]), i[own]
        here = find(int(group[at]))
        to = to[np.array([find(g) != here for g in group[to].tolist()], bool)]
        if not len(to):
            continue
        mark[code[starts[at] : starts[at] + n[at]]] = 1
        common = np.add.reduceat(mark[code], starts)[to]
        mark[code[starts[at] : starts[at] + n[at]]] = 0
        for x in to[(LEAST + OF) * common >= LEAST * (n[to] + n[at])].tolist():
            a, b = find(int(group[x])), find(int(group[at]))
            if a != b:
                root[max(a, b)] = min(a, b)
                yield min(a, b), max(a, b)


def settled(members: DataFrame, grouped: DataFrame, distinct: DataFrame, docs: DataFrame, masks: np.ndarray) -> DataFrame:
    """(a, b): links between groups that connect them as all verified pairs of _unsettled() rows would. members: (a, b) as
    it names them."""
    rows = members.select(F.col("a").alias("key"), F.col("b").alias("node"))
    sets = sets_of(rows.select("node").distinct(), distinct, docs)
    full = written(sets.where(F.size("set") > 0).join(grouped.select("node", *WORDS, "size", "group"), "node"), "wide-full")
    heavy = rows.join(full.select("node", "size"), "node").groupBy("key").agg(F.sum("size").alias("s")).where(F.col("s") > SETS)
    heavy = written(heavy.select("key", F.ceil(F.col("s") / SETS).cast("int").alias("n")), "wide-heavy")
    cut = rows.join(small(heavy, heavy.count()), "key", "left").withColumn("own", F.pmod(F.xxhash64(F.lit("block"), "node"), F.coalesce("n", F.lit(1))).cast("int"))
    cut = cut.withColumn("other", F.explode(F.sequence(F.lit(0), F.coalesce("n", F.lit(1)) - 1)))
    place = F.xxhash64("key", F.least("own", "other"), F.greatest("own", "other")).alias("place")
    met = cut.select(place, F.col("key").bitwiseAND((1 << _PART) - 1).alias("part"), "node").join(full, "node").select("place", *WORDS, "size", "group", "part", "set")

    def run(batches: Iterator[pa.RecordBatch]) -> Iterator[pa.RecordBatch]:
        def ready(kept: list[pa.RecordBatch]) -> pa.RecordBatch:
            one = pa.Table.from_batches(kept).combine_chunks().to_batches()[0]
            row = np.stack([c.to_numpy(zero_copy_only=False) for c in one.columns[1:8]], axis=1).astype(np.int64).view(np.uint64)
            many = one.column(8).value_lengths().to_numpy(zero_copy_only=False)
            found = list(_links(row, one.column(8).flatten().to_numpy(zero_copy_only=False), np.concatenate([[0], np.cumsum(many)[:-1]]).astype(np.int64), masks))
            return pa.RecordBatch.from_arrays([pa.array([a for a, _ in found], pa.int64()), pa.array([b for _, b in found], pa.int64())], names=["a", "b"])

        kept, name_ = [], None
        for batch in batches:
            own = batch.column(0).to_numpy()
            cuts = np.flatnonzero(np.concatenate([[True], own[1:] != own[:-1], [True]])).tolist()
            for a, b in itertools.pairwise(cuts):
                if kept and own[a] != name_:
                    yield ready(kept)
                    kept = []
                kept.append(batch.slice(a, b - a))
                name_ = own[a]
        if kept:
            yield ready(kept)

    return met.repartition("place").sortWithinPartitions("place").mapInArrow(lean(run), "a long, b long").distinct()


def groups(distinct: DataFrame, docs: DataFrame) -> DataFrame:
    """(node, root): the components of verified links, for every node. distinct: (node, size, t0, w0..w3)."""
    n = distinct.count()
    sample = distinct.orderBy(F.xxhash64(F.lit("sample"), "node")).limit(SAMPLE).select(*WORDS).toPandas().to_numpy(np.int64)
    chosen = parts(n, np.ascontiguousarray(sample).view(np.uint64)) if len(sample) else []
    masks = np.array([np.packbits(np.isin(np.arange(BITS), part), bitorder="little").view(np.uint64) for part in chosen]).reshape(-1, 4)
    near = written(candidates(distinct.withColumn("group", F.col("node")), chosen, _nearest), "wide-nearest")
    root = components(verified(near, distinct, docs))
    grouped = written(distinct.join(root, "node", "left").withColumn("group", F.coalesce("root", "node")).drop("root"), "wide-grouped")
    ends = written(near.select(F.explode(F.array("a", "b")).alias("node")).distinct(), "wide-ends")  # no other row has candidates
    members = written(candidates(grouped.join(small(ends, ends.count()), "node", "left_semi"), chosen, _unsettled(masks)), "wide-members")
    more = written(settled(members, grouped, distinct, docs, masks), "wide-more") if not members.isEmpty() else None
    if more is None or more.isEmpty():
        return grouped.select("node", F.col("group").alias("root"))
    joined = components(more).select(F.col("node").alias("group"), "root")
    return grouped.join(joined, "group", "left").select("node", F.coalesce("root", "group").alias("root"))


def classes(docs: DataFrame) -> DataFrame:
    """(doc, t0, t1, root): for every row the group that it belongs to, named by one of its nodes."""
    prints = written(fingerprints(docs), "wide-prints")
    distinct = written(prints.groupBy("node").agg(*[F.min(c).alias(c) for c in ("size", "t0", *WORDS)]), "wide-distinct")
    return prints.join(written(groups(distinct, docs), "wide-placed"), "node").select(*ROW, "root")


def survivors(docs: DataFrame) -> DataFrame:
    """The rows of `docs` that stay, with all their columns."""
    with passing(docs.sparkSession):
        found = written(classes(docs), "wide-classes", lasts=True)
    row = F.struct(*ROW)
    firsts = found.groupBy("root").agg(F.min(row).alias("first"), F.max(row).alias("last")).where("first <> last").select("root", "first")
    gone = written(found.join(written(firsts, "wide-firsts"), "root").where(row != F.col("first")).select(*ROW).distinct(), "wide-gone")
    keys = [f"__{c}" for c in ROW]
    stay = docs.select("*", *[c.alias(k) for c, k in zip(_rows(docs), keys, strict=True)])
    stay = stay.join(small(gone.toDF(*keys), gone.count()), keys, "left_anti")
    rows, different = found.agg(F.count("*"), F.count_distinct(*ROW)).first()
    return (stay.dropDuplicates(keys) if rows != different else stay).select(*[F.col(f"`{c}`") for c in docs.columns])
