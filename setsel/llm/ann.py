"""Approximate nearest neighbours: multiprobe hashing with p-stable projections.

A table's hash is k cells floor((a_i . x + b_i) / w) of Gaussian projections. A query visits its own bucket and those
whose cells differ by one in some places, in the order of the estimated chance that a neighbour lies there (the sum of
the squared distances to the crossed borders), in each of a few tables. The vectors of the visited buckets are ranked by
exact distance; what the tables give is merged.

Fit, at every size: `w` and the number of probes come from a bounded sample of queries (SAMPLE, documented) whose true
neighbours are found by one scan of all rows: the least number of probes at which their neighbours' buckets are visited
with the aimed share. Where that takes more than PROBES, the hash gets one projection less until it doesn't; without
projections there is one bucket, so some number of projections always does. All rows are indexed.

Buckets are dealt to groups by a hash, one above BLOCK vectors in parts. Only here vectors are shuffled, once for each
table, and a query's vector once for each group that it visits, with the buckets' names. Equal vectors are merged first,
by 128 bits of hash, with their k + 1 smallest ids. A query that has found fewer than k neighbours is answered by a scan
of all rows, in blocks of queries.

Vectors that are null, zero, or hold null or non-finite components take no part, neither do rows with a null id. Vectors
of different lengths are never compared. Repeated rows of an id and vector count once; rows with a query's own id aren't
its candidates. Ties go to the smaller id. An empty table gives no rows.
"""

from __future__ import annotations

import heapq
import itertools
import math
from collections.abc import Iterator

import numpy as np
import pyarrow as pa
from pyspark.sql import DataFrame, Window
from pyspark.sql import functions as F

from .common import small, written

SAMPLE, TABLES, PROBES = 48, 2, 2048
#: Vectors of one bucket that are compared in one place, vectors of a group (about), queries of one scan (about).
BLOCK, GROUP, ASKED = 256, 4096, 1024
#: Share of the sample's neighbours in visited buckets that the fit aims at.
AIM = 0.98


def usable(vec: F.Column) -> F.Column:
    finite = F.forall(vec, lambda x: x.isNotNull() & ~F.isnan(x) & (F.abs(x) < F.lit(float("inf"))))
    return F.coalesce(vec.isNotNull() & finite & F.exists(vec, lambda x: x != 0), F.lit(False))


def merged(rows: DataFrame, keep: int) -> DataFrame:
    """(ids, vec, h): each distinct vector with its `keep` smallest ids; h: a hash of the vector.

    Only vectors that occur more than once are grouped, and of them only ids are: a third of all rows may be one vector.
    """
    named = rows.select("id", "vec", F.xxhash64("vec").alias("h"), F.xxhash64(F.lit("vec"), "vec").alias("h2"))
    repeated = written(named.groupBy("h", "h2").count().where("count > 1").select("h", "h2"), "repeated-vectors")
    n = repeated.count()
    single = named.join(small(repeated, n), ["h", "h2"], "left_anti").select(F.array("id").alias("ids"), "vec", "h")
    if not n:
        return single
    many = named.join(small(repeated, n), ["h", "h2"], "left_semi")
    place = F.row_number().over(Window.partitionBy("h", "h2").orderBy("id"))
    ids = many.select("h", "h2", "id").distinct().withColumn("_p", place).where(F.col("_p") <= keep).groupBy("h", "h2").agg(F.array_sort(F.collect_list("id")).alias("ids"))
    return single.unionByName(many.groupBy("h", "h2").agg(F.first("vec").alias("vec")).join(ids, ["h", "h2"]).select("ids", "vec", "h"))


def probe_order(frac: np.ndarray, most: int) -> Iterator[list[tuple[int, int]]]:
    """Sets of (place, -1 or 1), the most promising first. frac: the query's place in its cell, 0 to 1, by projection."""
    yield []
    moves = sorted([(f * f, i, -1) for i, f in enumerate(frac)] + [((1 - f) ** 2, i, 1) for i, f in enumerate(frac)])
    heap, given = [(moves[0][0], (0,))] if moves else [], 1
    while heap and given < most:
        cost, chosen = heapq.heappop(heap)
        places = [moves[j][1] for j in chosen]
        if len(set(places)) == len(places):
            yield [moves[j][1:] for j in chosen]
            given += 1
        j = chosen[-1]
        if j + 1 < len(moves):
            heapq.heappush(heap, (cost - moves[j][0] + moves[j + 1][0], (*chosen[:-1], j + 1)))
            heapq.heappush(heap, (cost + moves[j + 1][0], (*chosen, j + 1)))


class Hashes:
    """The projections of all tables, the same on every executor."""

    def __init__(self, k: int, width: float, tables: int = TABLES, seed: int = 11):
        self.k, self.width, self.tables, self.seed = k, width, tables if k else 1, seed
        self.made: dict[int, tuple[np.ndarray, np.ndarray]] = {}

    def places(self, x: np.ndarray) -> np.ndarray:
        """(row, table, projection) in cells."""
        dim = x.shape[1]
        if dim not in self.made:
            rng = np.random.default_rng([self.seed, dim])
            self.made[dim] = rng.standard_normal((dim, self.tables * self.k)), rng.uniform(0, 1, self.tables * self.k)
        a, b = self.made[dim]
        return (x @ a / self.width + b).reshape(len(x), self.tables, self.k)

    def keys(self, cells: np.ndarray, table: int, dim: int) -> np.ndarray:
        """64-bit names of rows of cells."""
        h = np.full(len(cells), (table + 1) * 1_000_003 + dim, np.uint64)
        for i in range(self.k):
            h = (h ^ (cells[:, i].astype(np.int64).view(np.uint64) + np.uint64(0x9E3779B97F4A7C15))) * np.uint64(0xBF58476D1CE4E5B9)
            h ^= h >> np.uint64(29)
        return h.view(np.int64)

    def own(self, x: np.ndarray) -> np.ndarray:
        """Names of each row's buckets, a column for each table."""
        cells = np.floor(self.places(x))
        return np.stack([self.keys(cells[:, t], t, x.shape[1]) for t in range(self.tables)], axis=1)

    def probes(self, x: np.ndarray, table: int, most: int) -> np.ndarray:
        """Names of the buckets that one vector visits in a table, in order."""
        place = self.places(x[None, :])[0, table]
        cell = np.floor(place)
        rows = []
        for moves in probe_order(place - cell, most):
            row = cell.copy()
            for i, d in moves:
                row[i] += d
            rows.append(row)
        return self.keys(np.array(rows).reshape(len(rows), self.k), table, len(x))


def matrices(vec: pa.ListArray) -> Iterator[tuple[np.ndarray, np.ndarray]]:
    """(rows, their vectors in double precision) for each length of vectors in a column."""
    size = vec.value_lengths().to_numpy(zero_copy_only=False)
    for dim in np.unique(size):
        at = np.flatnonzero(size == dim)
        yield at, vec.take(pa.array(at)).flatten().to_numpy(zero_copy_only=False).astype(float).reshape(len(at), dim)


def nearest(asked: np.ndarray, x: np.ndarray, least: np.ndarray, k: int, seen: np.ndarray | None = None) -> Iterator[tuple[np.ndarray, np.ndarray]]:
    """For each asked vector the k nearest rows of x, ties by `least`, and their exact distances. seen: (asked, row),
    which rows it may look at. Products of matrices choose the rows, up to their rounding; distances are then exact."""
    norm, own = (x * x).sum(axis=1), (asked * asked).sum(axis=1)
    step = max(1, (1 << 22) // max(1, len(x)))
    for lo in range(0, len(asked), step):
        square = norm[None, :] + own[lo : lo + step, None] - 2 * (asked[lo : lo + step] @ x.T)
        if seen is not None:
            square[~seen[lo : lo + step]] = np.inf
        room = 1e-9 * (norm.max(initial=0.0) + own[lo : lo + step])
        for i, row in enumerate(square):
            edge = np.partition(row, k - 1)[k - 1] if len(row) > k else np.inf
            at = np.flatnonzero(row <= edge + room[i]) if edge < np.inf else np.flatnonzero(row < np.inf)
            d = np.sqrt(((x[at] - asked[lo + i]) ** 2).sum(axis=1))
            o = np.lexsort((least[at], d))[:k]
            yield at[o], d[o]


def _lists(parts: list[pa.Array], kind: pa.DataType) -> pa.Array:
    return pa.concat_arrays(parts) if parts else pa.array([], pa.list_(kind))


_FOUND = "query_id long, ids array<long>, score double"


def _found(query: list[int], many: list[int], ids: list[pa.Array], score: list[np.ndarray]) -> pa.RecordBatch:
    return pa.RecordBatch.from_arrays(
        [pa.array(np.repeat(np.array(query, np.int64), many)), _lists(ids, pa.int64()), pa.array(np.concatenate([np.zeros(0), *score]))], names=["query_id", "ids", "score"],
    )


def _scan(data: DataFrame, queries: list[tuple[int, list[float]]], k: int) -> DataFrame:
    """(query_id, ids, score): the k + 1 nearest distinct vectors of each query within each batch of all rows."""
    shared = data.sparkSession.sparkContext.broadcast([(q, np.array(v, float)) for q, v in queries])

    def run(batches: Iterator[pa.RecordBatch]) -> Iterator[pa.RecordBatch]:
        for batch in batches:
            all_ids = batch.column("ids")
            for at, x in matrices(batch.column("vec")):
                own = [(q, v) for q, v in shared.value if len(v) == x.shape[1]]
                if own:
                    ids = all_ids.take(pa.array(at))
                    got = list(nearest(np.array([v for _, v in own]), x, _least(ids), k + 1))
                    yield _found([q for q, _ in own], [len(i) for i, _ in got], [ids.take(pa.array(i)) for i, _ in got], [d for _, d in got])

    return data.select("ids", "vec").mapInArrow(run, _FOUND)


def _least(ids: pa.ListArray) -> np.ndarray:
    """The first of each list: ids are sorted."""
    return ids.flatten().to_numpy(zero_copy_only=False)[np.concatenate([[0], np.cumsum(ids.value_lengths().to_numpy(zero_copy_only=False))[:-1]]).astype(np.int64)] if len(ids) else np.zeros(0, np.int64)


def fit(data: DataFrame, queries: DataFrame, n: int, k: int) -> tuple[Hashes, int]:
    """(hashes, probes) for n distinct vectors."""
    sample = [(r["id"], r["vec"]) for r in queries.orderBy(F.xxhash64("id"), "id").limit(SAMPLE).collect()]
    best = _scan(data, sample, k).withColumn("_r", F.row_number().over(Window.partitionBy("query_id").orderBy("score", F.col("ids")[0]))).where(F.col("_r") <= k + 1)
    best = best.where("score > 0").withColumn("first", F.col("ids")[0]).select("query_id", "score", "first").toPandas()
    wanted = data.withColumn("first", F.col("ids")[0]).join(small(data.sparkSession.createDataFrame([(int(i),) for i in sorted(set(best["first"]))], "first long"), SAMPLE * (k + 1)), "first").select("first", "vec").collect()
    vecs: dict[int, list[list[float]]] = {}
    for r in wanted:
        vecs.setdefault(r["first"], []).append(r["vec"])
    far = best.groupby("query_id")["score"].max()
    width = 2.8 * float(far.median()) if len(far) else 1.0
    near = {q: np.array([v for i in best[best["query_id"] == q]["first"] for v in vecs[i] if len(v) == len(own)], float).reshape(-1, len(own)) for q, own in sample}
    for projections in range(min(24, max(4, round(math.log2(max(2, n)) / 2))), -1, -1):
        hashes, first = Hashes(projections, width), []
        for q, own in sample:
            if len(near[q]):
                steps = np.full(len(near[q]), PROBES)
                for t, keys in enumerate(hashes.own(near[q]).T):
                    order = {int(key): i for i, key in reversed(list(enumerate(hashes.probes(np.array(own, float), t, PROBES))))}
                    steps = np.minimum(steps, [order.get(int(key), PROBES) for key in keys])
                first += steps.tolist()
        probes = int(np.quantile(first, AIM, method="higher")) + 1 if first else 1
        if probes <= PROBES:
            return hashes, probes
    raise AssertionError("one bucket holds all")


def search(rows: DataFrame, queries: DataFrame, k: int = 10) -> DataFrame:
    """(query_id, rank, vec_id, score). rows, queries: (id long, vec: array of float or double), usable ones."""
    data = written(merged(rows, k + 1), "vectors")
    asked = written(queries.select("id", "vec").distinct(), "asked")
    n, n_asked = data.count(), asked.count()
    hashes, probes = fit(data, asked, n, k)
    parts = int(rows.sparkSession.conf.get("spark.sql.shuffle.partitions"))
    groups = max(parts, -(-n * hashes.tables // GROUP))
    kind = rows.schema["vec"].dataType.simpleString()

    def index(batches: Iterator[pa.RecordBatch]) -> Iterator[pa.RecordBatch]:
        for batch in batches:
            for at, x in matrices(batch.column("vec")):
                own, took = hashes.own(x), batch.take(pa.array(at))
                for t in range(hashes.tables):
                    yield pa.RecordBatch.from_arrays([pa.array(own[:, t]), *took.columns], names=["key", *took.schema.names])

    def named(batches: Iterator[pa.RecordBatch]) -> Iterator[pa.RecordBatch]:
        for batch in batches:
            for _, x in matrices(batch.column("vec")):
                yield pa.RecordBatch.from_arrays([pa.array(hashes.own(x).ravel())], names=["key"])

    def visit(batches: Iterator[pa.RecordBatch]) -> Iterator[pa.RecordBatch]:
        for batch in batches:
            ids = batch.column("id").to_numpy(zero_copy_only=False)
            for at, x in matrices(batch.column("vec")):
                for i, v in zip(at.tolist(), x, strict=True):
                    keys = np.unique(np.concatenate([hashes.probes(v, t, probes) for t in range(hashes.tables)]))
                    yield pa.RecordBatch.from_arrays([pa.array(keys), pa.array(np.full(len(keys), ids[i], np.int64)), pa.array(np.full(len(keys), v.shape[0], np.int32))], names=["key", "id", "dim"])

    large = written(data.select("vec").mapInArrow(named, "key long").groupBy("key").count().where(F.col("count") > BLOCK).select("key", F.ceil(F.col("count") / BLOCK).cast("int").alias("n")), "large-buckets")
    n_large = large.count()
    group = F.pmod(F.xxhash64("key", "part"), F.lit(groups)).alias("group")
    held = data.select("ids", "vec", "h").mapInArrow(index, f"key long, ids array<long>, vec {kind}, h long").join(small(large, n_large), "key", "left")
    held = held.withColumn("part", F.pmod(F.xxhash64(F.lit("part"), "h"), F.coalesce("n", F.lit(1))).cast("int"))
    sent = asked.mapInArrow(visit, "key long, id long, dim int").join(small(large, n_large), "key", "left")
    sent = sent.withColumn("part", F.explode(F.sequence(F.lit(0), F.coalesce("n", F.lit(1)) - 1))).select(group, "id", "dim", "key")
    sent = sent.groupBy("group", "id", "dim").agg(F.collect_set("key").alias("keys"))
    sent = sent.join(small(asked.withColumn("dim", F.size("vec")), n_asked), ["id", "dim"]).select("group", F.lit(1).alias("asks"), F.array("id").alias("ids"), "keys", "vec")
    both = held.select(group, F.lit(0).alias("asks"), "ids", F.array("key").alias("keys"), "vec").unionByName(sent)

    def meet(batches: Iterator[pa.RecordBatch]) -> Iterator[pa.RecordBatch]:
        held_in, kept = None, []  # the rows that wait for their group's queries
        for batch in batches:
            name, asks = batch.column(0).to_numpy(), batch.column(1).to_numpy()
            cuts = np.flatnonzero(np.concatenate([[True], (name[1:] != name[:-1]) | (asks[1:] != asks[:-1]), [True]]))
            for a, b in itertools.pairwise(cuts.tolist()):
                if name[a] != held_in:
                    held_in, kept = name[a], []
                if not asks[a]:
                    kept.append(batch.slice(a, b - a).select(["ids", "keys", "vec"]))
                elif kept:
                    here = pa.Table.from_batches(kept).combine_chunks().to_batches()[0] if len(kept) > 1 else kept[0]
                    kept = [here]
                    yield from _meeting(here, batch.slice(a, b - a), k + 1)

    met = both.repartition("group").sortWithinPartitions("group", "asks").select("group", "asks", "ids", "keys", "vec").mapInArrow(meet, _FOUND)
    top = written(_top(met, k), "found")
    lacking = written(asked.join(top.groupBy("query_id").count().where(F.col("count") >= min(k, n - 1)).select(F.col("query_id").alias("id")), "id", "left_anti"), "short")
    blocks = -(-lacking.count() // ASKED)
    scanned = []
    for b in range(blocks):  # blocks of queries against all rows, for those that the index has left short
        own = lacking.where(F.pmod(F.xxhash64(F.lit("asked"), "id"), F.lit(blocks)) == b).collect()
        scanned.append(written(_top(_scan(data, [(r["id"], r["vec"]) for r in own], k), k), "scanned"))
    if scanned:
        top = top.join(lacking.select(F.col("id").alias("query_id")), "query_id", "left_anti")
    for one in scanned:
        top = top.unionByName(one)
    return top


def _meeting(here: pa.RecordBatch, asked: pa.RecordBatch, k: int) -> Iterator[pa.RecordBatch]:
    """What queries find among a group's rows, each in the buckets that it visits."""
    names, code = np.unique(here.column("keys").flatten().to_numpy(zero_copy_only=False), return_inverse=True)
    for at, x in matrices(here.column("vec")):
        ids = here.column("ids").take(pa.array(at))
        least = _least(ids)
        for own, v in matrices(asked.column("vec")):
            if v.shape[1] != x.shape[1]:
                continue
            took = asked.take(pa.array(own))
            keys = took.column("keys")
            row = np.repeat(np.arange(len(own)), keys.value_lengths().to_numpy(zero_copy_only=False))
            key = keys.flatten().to_numpy(zero_copy_only=False)
            where = np.minimum(np.searchsorted(names, key), len(names) - 1)
            hit = np.zeros((len(own), len(names)), bool)
            hit[row[names[where] == key], where[names[where] == key]] = True
            query = took.column("ids").flatten().to_numpy(zero_copy_only=False)
            for lo in range(0, len(own), step := max(1, (1 << 24) // len(x))):
                got = list(nearest(v[lo : lo + step], x, least, k, hit[lo : lo + step][:, code[at]]))
                yield _found(query[lo : lo + step].tolist(), [len(i) for i, _ in got], [ids.take(pa.array(i)) for i, _ in got], [d for _, d in got])


def _top(met: DataFrame, k: int) -> DataFrame:
    """(query_id, rank, vec_id, score) of the k nearest ids other than the query's."""
    each = met.select("query_id", F.explode("ids").alias("vec_id"), "score").where("vec_id <> query_id").groupBy("query_id", "vec_id").agg(F.min("score").alias("score"))
    rank = F.row_number().over(Window.partitionBy("query_id").orderBy("score", "vec_id")).cast("int")
    return each.withColumn("rank", rank).where(F.col("rank") <= k).select("query_id", "rank", "vec_id", "score")


def neighbours(table: DataFrame, every: int = 100, k: int = 10) -> DataFrame:
    """Searches (vec_id, embedding); the queries are the rows whose vec_id is divisible by `every`."""
    exact = table.schema["embedding"].dataType.simpleString() == "array<float>"
    vec = F.col("embedding") if exact else F.col("embedding").cast("array<double>")
    rows = table.select(F.col("vec_id").cast("long").alias("id"), vec.alias("vec")).where(F.col("id").isNotNull() & usable(F.col("vec")))
    return search(rows, rows.where(F.col("id") % every == 0), k)
