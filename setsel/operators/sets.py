"""An index that isn't stored: sets stay whole, one row a set, and are weighed where they are.

A row holds all of a set's tokens, so document frequencies, lengths, weights and scores need no shuffle of entries: the
dictionary comes from counts by batch, and with it at hand each batch is weighed by itself. What a query doesn't read is
never written. The weights are those of `weights`, in the same arithmetic.
"""

from __future__ import annotations

from collections.abc import Iterator
from dataclasses import dataclass
from functools import cached_property

import numpy as np
import pyarrow as pa
import pyarrow.compute as pc
from pyspark.sql import DataFrame
from pyspark.sql import functions as F

from setsel.functions.fixed import UNIT, nearest, tau_units
from setsel.functions.hashing import band, cutoff, h60
from setsel.functions.tokens import gram_list
from setsel.sources.scratch import settled

from . import weights
from .estimate import sized

#: Tokens that every worker holds, the most frequent ones; the entries of rarer ones meet their weights by a join.
HELD_TOKENS = 200_000
#: Cells of queries and sets that a worker scores at a time.
BLOCK = 1_000_000

Batches = Iterator[pa.RecordBatch]


def _strings(column: pa.ChunkedArray | pa.Array) -> pa.Array:
    return pa.concat_arrays([c.cast(pa.string()) for c in getattr(column, "chunks", [column])] or [pa.array([], pa.string())])


def _grams(pieces: pa.Array) -> tuple[np.ndarray, pa.DictionaryArray]:
    """Each piece's number of 3-grams, and the grams as whole numbers of three code points; pieces have three at least."""
    size = pc.utf8_length(pieces).to_numpy(zero_copy_only=False).astype(np.int64)
    c = np.frombuffer("".join(pieces.to_pylist()).encode("utf-32-le"), np.uint32).astype(np.int64)
    if not len(c):
        return size, pa.array([], pa.int64()).dictionary_encode()
    inside = np.ones(len(c), bool)
    ends = np.cumsum(size)
    inside[ends - 1] = inside[ends - 2] = False
    return size - 2, pa.array(((c[:-2] << 42) | (c[1:-1] << 21) | c[2:])[inside[:-2]]).dictionary_encode()


def _spelled(grams: pa.Array) -> pa.Array:
    g = grams.to_numpy(zero_copy_only=False)
    points = np.stack([g >> 42, (g >> 21) & 0x1FFFFF, g & 0x1FFFFF], axis=1).astype("<u4").tobytes().decode("utf-32-le")
    return pa.array([points[i : i + 3] for i in range(0, len(points), 3)], pa.string())


def _entries(batch: pa.RecordBatch, cut: bool = False) -> tuple[np.ndarray, np.ndarray, np.ndarray, pa.Array]:
    """(place, code, tf) of each distinct token of each set, by the set's place in the batch; and the batch's tokens. cut:
    the tokens are the 3-grams of the listed strings."""
    column = batch.column("toks")
    at = np.repeat(np.arange(len(column), dtype=np.int64), column.value_lengths().to_numpy(zero_copy_only=False))
    if cut:
        sizes, tokens = _grams(column.flatten())
        at, names = np.repeat(at, sizes), _spelled(tokens.dictionary)
    else:
        tokens = column.flatten().dictionary_encode()
        names = _strings(tokens.dictionary)
    n = max(len(names), 1)
    key, tf = np.unique(at * n + tokens.indices.to_numpy(zero_copy_only=False), return_counts=True)
    return key // n, key % n, tf, names


def _codes(tokens: pa.Array, names: pa.Array) -> np.ndarray:
    """The place of each token among the names, or -1."""
    return pc.fill_null(pc.index_in(tokens, names), -1).to_numpy(zero_copy_only=False).astype(np.int64)


def _starts(place: np.ndarray) -> np.ndarray:
    return np.flatnonzero(np.diff(place, prepend=-1))


def _squares(tf: np.ndarray, idf9: np.ndarray) -> np.ndarray:
    """What an entry adds to its set's squared length, as in weights.lengths()."""
    x = (tf * idf9) / float(UNIT)
    return np.floor(x * x * 1e6 + 0.5).astype(np.int64)


def _weights(place: np.ndarray, tf: np.ndarray, idf9: np.ndarray) -> np.ndarray:
    """w9 by entry, as in weights.postings()."""
    if not len(place):
        return tf
    start = _starts(place)
    len_ = np.sqrt(np.add.reduceat(_squares(tf, idf9), start) / 1e6)
    return np.floor((tf * idf9) / np.repeat(len_, np.diff(start, append=len(place))) + 0.5).astype(np.int64)


def _counted(batch: pa.RecordBatch, cut: bool) -> pa.RecordBatch:
    """(token, df, max_tf) of a batch; with token null, df is the number of sets with an id."""
    _, code, tf, tokens = _entries(batch, cut)
    top = np.zeros(len(tokens), np.int64)
    np.maximum.at(top, code, tf)
    names = pa.concat_arrays([tokens, pa.array([None], pa.string())])
    sets = len(batch) - batch.column("sid").null_count
    return pa.RecordBatch.from_arrays([names, pa.array(np.append(np.bincount(code, minlength=len(tokens)), sets)), pa.array(np.append(top, 0).astype(np.int32))], ["token", "df", "max_tf"])


@dataclass
class Sets:
    """bags: (sid, toks), one row a set with at least one token, toks with repeats. Stands for index.Index where a query
    reads few lists or only sums over them; weighed by tf and idf. cut: the tokens are the 3-grams of toks."""

    bags: DataFrame
    cut: bool = False

    @cached_property
    def dictionary(self) -> DataFrame:
        """weights.dictionary(), settled."""
        cut = self.cut
        counts = self.bags.select("sid", "toks").mapInArrow(lambda batches: (_counted(b, cut) for b in batches), "token string, df long, max_tf int").groupBy("token").agg(F.sum("df").alias("df"), F.max("max_tf").alias("max_tf"))
        counts = settled(counts, "counts")
        per = counts.where("token is not null").crossJoin(F.broadcast(counts.where("token is null").select(F.col("df").alias("n"))))
        return settled(per.select("token", "df", weights.idf9(F.col("n"), F.col("df")).alias("idf9"), "max_tf", "n", F.lit(0).alias("epoch")), "dictionary")

    @cached_property
    def _least(self) -> int:
        """The least document frequency of held tokens."""
        n, least = 0, None
        for df, tokens in sorted(map(tuple, self.dictionary.groupBy("df").count().collect()), reverse=True):
            n += tokens
            if n > HELD_TOKENS:
                return df + 1
            least = df
        return least or 1

    @cached_property
    def fits(self) -> bool:
        """Whether all tokens are held."""
        return self.dictionary.where(F.col("df") < self._least).isEmpty()

    @cached_property
    def _held(self) -> tuple[pa.Array, np.ndarray]:
        table = self.dictionary.where(F.col("df") >= self._least).select("token", "idf9").toArrow()
        return _strings(table.column("token")), table.column("idf9").to_numpy()

    @property
    def lengths(self) -> DataFrame:
        """(sid) of all sets that have a row in weights.postings()."""
        return self.bags.where("sid is not null").select("sid")

    def queries(self, sids: DataFrame) -> DataFrame:
        """index.Index.queries()."""
        listed = F.flatten(F.transform("toks", lambda s: gram_list(s))) if self.cut else F.col("toks")
        own = self.bags.join(sized(settled(sids.select("sid").distinct(), "asked-ids")), "sid", "left_semi").select(F.col("sid").alias("qid"), F.explode(listed).alias("token"))
        return weights.query_tokens(own.groupBy("qid", "token").agg(F.count("*").cast("int").alias("tf")), self.dictionary)

    def list_stats(self) -> DataFrame:
        """weights.list_stats() of all lists, from sums by batch; for dictionaries that workers hold."""
        if not self.fits:
            raise ValueError(f"more than {HELD_TOKENS} tokens")
        (names, idf9), cut = self._held, self.cut

        def run(batches: Batches) -> Batches:
            for batch in batches:
                place, code, tf, tokens = _entries(batch, cut)
                w9 = _weights(place, tf, idf9[_codes(tokens, names)[code]])
                top = np.zeros(len(tokens), np.int64)
                np.maximum.at(top, code, w9)
                yield pa.RecordBatch.from_arrays([tokens, pa.array(np.bincount(code, minlength=len(tokens))), pa.array(top)], ["token", "list_size", "top_w9"])

        per = self.bags.where("sid is not null").select("sid", "toks").mapInArrow(run, "token string, list_size long, top_w9 long")
        return per.groupBy("token").agg(F.sum("list_size").alias("list_size"), F.max("top_w9").alias("top_w9"))

    def lists(self, query_tokens: DataFrame) -> DataFrame:
        """weights.postings() of the tokens that the queries have. A set is one row until its length is known, with its
        entries of these tokens, and its tokens that aren't held; these rows are settled."""
        (names, idf9), cut = self._held, self.cut
        asked = query_tokens.where("known").select("token", "idf9").distinct().toArrow()
        wanted = _strings(asked.column("token"))

        def run(batches: Batches) -> Batches:
            for batch in batches:
                place, code, tf, tokens = _entries(batch, cut)
                held, want = _codes(tokens, names)[code], _codes(tokens, wanted)[code]
                weight = np.append(idf9, 0)[held]  # a token that isn't held adds nothing here
                start = _starts(place)
                sums = [np.add.reduceat(x, start) if len(start) else x for x in (_squares(tf, weight), tf)]
                top = np.maximum.reduceat(tf, start) if len(start) else tf
                has = np.unique(place[want >= 0])
                at = np.searchsorted(place[start], has)

                def listed(on: np.ndarray, x: pa.Array, place: np.ndarray = place, has: np.ndarray = has) -> pa.Array:
                    return pa.ListArray.from_arrays(pa.array(np.searchsorted(place[on], np.append(has, len(batch))).astype(np.int32)), x)

                own, rare = want >= 0, (held < 0) & np.isin(place, has)
                lists = [listed(own, pa.array(x[own].astype(np.int32))) for x in (want, tf)] + [listed(rare, tokens.take(pa.array(code[rare]))), listed(rare, pa.array(tf[rare].astype(np.int32)))]
                sid, h = (batch.column(c).take(pa.array(has)) for c in ("sid", "h"))
                yield pa.RecordBatch.from_arrays([sid, h, *(pa.array(x[at].astype(np.int64)) for x in sums), pa.array(top[at].astype(np.int32)), *lists], ["sid", "h", "s", "size", "set_max_tf", "codes", "tfs", "rare", "rare_tfs"])

        rows = self.bags.where("sid is not null").select("sid", "toks", h60(F.col("sid")).alias("h"))
        rows = rows.mapInArrow(run, "sid long, h long, s long, size long, set_max_tf int, codes array<int>, tfs array<int>, rare array<string>, rare_tfs array<int>")
        rows = settled(rows.select("sid", "h", "s", "size", "set_max_tf", F.arrays_zip("codes", "tfs").alias("own"), F.arrays_zip(F.col("rare").alias("token"), F.col("rare_tfs").alias("tf")).alias("rare")), "sets")
        if self.fits:
            rows = rows.withColumn("r", F.lit(0))
        else:
            rows = rows.join(sized(self._rare(rows)), "sid", "left")
        each = rows.select("sid", "h", F.sqrt((F.col("s") + F.coalesce("r", F.lit(0))) / 1e6).alias("len"), "size", "set_max_tf", F.explode("own").alias("e")).select("*", "e.codes", F.col("e.tfs").alias("tf"))
        named = self.bags.sparkSession.createDataFrame([(i, t, w) for i, (t, w) in enumerate(zip(wanted.to_pylist(), asked.column("idf9").to_pylist(), strict=True))], "codes int, token string, idf9 long")
        each = each.join(F.broadcast(named), "codes")
        return each.select("token", "sid", "tf", nearest(F.col("tf") * F.col("idf9") / F.col("len")).alias("w9"), "len", "size", "set_max_tf", "h", band(F.col("h")).alias("hband"))

    def _rare(self, rows: DataFrame) -> DataFrame:
        """(sid, r): what the tokens that aren't held add to a set's squared length."""
        entries = rows.select("sid", F.explode("rare").alias("e")).select("sid", "e.token", "e.tf")
        x = F.col("tf") * F.col("idf9") / F.lit(float(UNIT))
        return settled(entries.join(self.dictionary.where(F.col("df") < self._least).select("token", "idf9"), "token").groupBy("sid").agg(F.sum(nearest(x * x * 1e6)).alias("r")), "rare")

    def run_counts(self, query_tokens: DataFrame, taus: list[float], rates: list[float], runs: list[int]) -> DataFrame:
        """One row a query: t0.. (answers by threshold) and, by run k and rate i, r{k}_{i}, h{k}_{i}, a{k}_{i}_{j}: sampled
        ids, the largest of their hashes (0 without any) and the answers among them. Each set meets all queries where it
        is, a block of sets by all queries at a time; only sums by task leave it. For dictionaries that workers hold."""
        (names, idf9), cut = self._held, self.cut
        q = query_tokens.where("known").select("qid", "token", "qw9").toArrow()
        qids, by = np.unique(q.column("qid").to_numpy(), return_inverse=True)
        at_code, qw9 = _codes(_strings(q.column("token")), names), q.column("qw9").to_numpy()
        asked = {int(c): (by[at_code == c], qw9[at_code == c]) for c in np.unique(at_code)}
        most, cuts, block = [tau_units(t) for t in taus], [cutoff(x) for x in rates], max(1, BLOCK // max(1, len(qids)))
        sums = [f"t{j}" for j in range(len(taus))] + [c for k in runs for i in range(len(rates)) for c in (f"r{k}_{i}", *(f"a{k}_{i}_{j}" for j in range(len(taus))))]
        tops = [f"h{k}_{i}" for k in runs for i in range(len(rates))]

        def run(batches: Batches) -> Batches:
            out = {c: np.zeros(len(qids), np.int64) for c in sums + tops}
            for batch in batches:
                place, code, tf, tokens = _entries(batch, cut)
                code = _codes(tokens, names)[code]
                w9 = _weights(place, tf, idf9[code])
                for lo in range(0, len(batch), block):
                    n, (a, b) = min(block, len(batch) - lo), np.searchsorted(place, [lo, lo + block])
                    score, met = np.zeros((len(qids), n), np.int64), np.zeros((len(qids), n), bool)
                    order = np.argsort(code[a:b], kind="stable") + a
                    for part in np.split(order, np.flatnonzero(np.diff(code[order])) + 1):
                        if len(part) and (own := asked.get(int(code[part[0]]))) is not None:
                            cells = np.ix_(own[0], place[part] - lo)  # a query and a set have a token once
                            score[cells] += own[1][:, None] * w9[part][None, :]
                            met[cells] = True
                    reached = [met & (score >= m) for m in most]
                    for j, x in enumerate(reached):
                        out[f"t{j}"] += x.sum(axis=1)
                    for k in runs:
                        h = batch.column(f"h{k}").to_numpy(zero_copy_only=False)[lo : lo + n]
                        for i, c in enumerate(cuts):
                            on = np.flatnonzero(h <= c)
                            out[f"r{k}_{i}"] += met[:, on].sum(axis=1)
                            out[f"h{k}_{i}"] = np.maximum(out[f"h{k}_{i}"], np.where(met[:, on], h[on], 0).max(axis=1, initial=0))
                            for j, x in enumerate(reached):
                                out[f"a{k}_{i}_{j}"] += x[:, on].sum(axis=1)
            yield pa.RecordBatch.from_arrays([pa.array(qids), *(pa.array(x) for x in out.values())], ["qid", *out])

        rows = self.bags.where("sid is not null").select("sid", "toks", *[h60(F.col("sid"), k).alias(f"h{k}") for k in runs])
        per = rows.mapInArrow(run, "qid long, " + ", ".join(f"{c} long" for c in sums + tops))
        return per.groupBy("qid").agg(*[F.sum(c).alias(c) for c in sums], *[F.max(c).alias(c) for c in tops])
