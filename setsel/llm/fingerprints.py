"""Document fingerprints from prefix polynomial hashes.

A text's prefix array holds the sums of c_j * B^j over its code points modulo a prime, for two primes. The hash of any
span is a difference of two entries, shifted by a power of B, so two spans of any texts are compared in constant time
and the longest common extension of two places is found by binary search.

A fingerprint is a string: the length, the hash of the whole text, and hashes of the prefixes and suffixes whose
lengths lie on a geometric grid. Two fingerprints are alike by the longest prefix and suffix on the grid that both
share, over the longer length: a lower bound of the true share, within one step of the grid.

Null texts are empty; the fingerprint of the empty text is the same for all of them. Null ids sort first; equal ids
sort by their texts' hashes. Texts are processed whole, one at a time. An empty table gives no rows; a table of one document has that
document as its own successor. Other columns are not read.
"""

from __future__ import annotations

import hashlib
import itertools
import math
from collections.abc import Iterator

import numpy as np
import pyarrow as pa
from pyspark.sql import DataFrame
from pyspark.sql import functions as F

from .common import small

#: Two primes below 2^31 and a base for each.
PRIMES = ((2_147_483_647, 1_103_515_245), (2_147_483_629, 987_654_323))
STEP, FIRST = 2 ** (1 / 4), 1

_powers = [np.ones(1, np.uint64), np.ones(1, np.uint64)]
_grid = [FIRST]


def powers(n: int, which: int) -> np.ndarray:
    """B^0 .. B^(n-1) at least, by doubling."""
    p, base = PRIMES[which]
    while len(_powers[which]) < n:
        old = _powers[which]
        _powers[which] = np.concatenate([old, old * np.uint64(pow(base, len(old), p)) % np.uint64(p)])
    return _powers[which]


def grid(n: int) -> list[int]:
    """The grid's lengths up to n."""
    while _grid[-1] <= n:
        _grid.append(max(_grid[-1] + 1, math.ceil(_grid[-1] * STEP)))
    return [g for g in _grid if g <= n]


def points(text: str) -> np.ndarray:
    return np.frombuffer(text.encode("utf-32-le"), np.uint32).astype(np.uint64)


class Prefixes:
    """The prefix arrays of one text."""

    def __init__(self, code: np.ndarray):
        self.n = len(code)
        self.sums = [np.concatenate([np.zeros(1, np.uint64), np.cumsum((code + np.uint64(1)) * powers(self.n, k)[: self.n] % np.uint64(p))]) % np.uint64(p) for k, (p, _) in enumerate(PRIMES)]

    def span(self, start: int, end: int) -> tuple[int, int]:
        """Both hashes of a span, still multiplied by B^start."""
        return tuple((int(s[end]) - int(s[start])) % p for s, (p, _) in zip(self.sums, PRIMES, strict=True))

    def same(self, start: int, other: Prefixes, at: int, length: int) -> bool:
        """Whether text[start : start + length] equals other[at : at + length]."""
        a, b = self.span(start, start + length), other.span(at, at + length)
        return all(x * pow(base, at, p) % p == y * pow(base, start, p) % p for x, y, (p, base) in zip(a, b, PRIMES, strict=True))

    def extension(self, start: int, other: Prefixes, at: int) -> int:
        """The longest common extension of both places, by binary search."""
        lo, hi = 0, min(self.n - start, other.n - at)
        while lo < hi:
            mid = (lo + hi + 1) // 2
            lo, hi = (mid, hi) if self.same(start, other, at, mid) else (lo, mid - 1)
        return lo

    def at(self, lengths: list[int]) -> list[int]:
        """24 bits of the hash of each prefix."""
        return ((self.sums[0][lengths] ^ (self.sums[1][lengths] << np.uint64(7))) & np.uint64(0xFFFFFF)).tolist()


def fingerprint(code: np.ndarray, arrays: Prefixes | None = None) -> str:
    """length:whole:prefixes:suffixes, hashes in hexadecimal."""
    ahead, behind = arrays or Prefixes(code), Prefixes(code[::-1])
    at = grid(len(code))
    line = lambda x: "".join(f"{v:06x}" for v in x.at(at))
    return f"{len(code)}:{int(ahead.sums[0][-1]):08x}{int(ahead.sums[1][-1]):08x}:{line(ahead)}:{line(behind)}"


def _shared(a: str, b: str) -> int:
    """How many 6-digit hashes both start with."""
    lo, hi = 0, min(len(a), len(b)) // 6
    while lo < hi:
        mid = (lo + hi + 1) // 2
        lo, hi = (mid, hi) if a[6 * mid - 6 : 6 * mid] == b[6 * mid - 6 : 6 * mid] else (lo, mid - 1)
    return lo


def likeness(a: str, b: str) -> float:
    """0 to 1, from two fingerprints."""
    n, whole, pre, suf = a.split(":")
    m, other, pre2, suf2 = b.split(":")
    if (n, whole) == (m, other):
        return 1.0
    long, short = max(int(n), int(m)), min(int(n), int(m))
    ahead, behind = _shared(pre, pre2), _shared(suf, suf2)
    at = grid(short)
    return min(short, (at[ahead - 1] if ahead else 0) + (at[behind - 1] if behind else 0)) / long


def _bucket(key: F.Column, bounds: list[int]) -> F.Column:
    """How many bounds are at most `key`, in two steps of about the root of their number."""
    if not bounds:
        return F.lit(0)
    width = math.isqrt(len(bounds) - 1) + 1
    fine = [bounds[i : i + width] for i in range(0, len(bounds), width)]
    below = lambda array: F.size(F.filter(array, lambda b: b <= key))
    coarse = below(F.array(*[F.lit(x[0]) for x in fine]))
    table = F.array(*[F.array(*[F.lit(v) for v in x]) for x in fine])
    return F.when(coarse == 0, 0).otherwise((coarse - 1) * width + below(F.element_at(table, F.greatest(coarse, F.lit(1)))))


#: Bounds of ranges of ids that are written out; buckets in all, whose first documents come to the driver.
BOUNDS, BUCKETS = 4096, 200_000


def with_successors(docs: DataFrame, docs_per_bucket: int = 4000) -> DataFrame:
    """doc_id, text, bucket, guest: in each bucket the documents in order, then, as a guest, the one that follows them.

    Buckets are ranges of doc_id. At most BOUNDS of them are told by approximate quantiles; each is cut evenly into as
    many buckets as its count asks for, an id that fills quantiles alone by the hash of its texts. Beyond BUCKETS buckets
    of docs_per_bucket documents, buckets grow; their documents are sorted outside of memory and read one by one.
    """
    spark = docs.sparkSession
    text = F.coalesce("text", F.lit(""))
    keyed = docs.select("doc_id", text.alias("text"), F.coalesce(F.col("doc_id").cast("long"), F.lit(-(2**63))).alias("_k"), F.xxhash64(text).alias("_t"))
    n = keyed.count()
    each = max(docs_per_bucket, n // BUCKETS)
    k = max(1, min(BOUNDS, n // each))
    cuts = (keyed.agg(F.percentile_approx("_k", [i / k for i in range(1, k)], 100_000)).first()[0] if k > 1 else None) or []
    alone = {a for a, b in itertools.pairwise(cuts) if a == b}
    bounds = sorted({*cuts, *(a + 1 for a in alone)})
    ranged = keyed.withColumn("_range", _bucket(F.col("_k"), bounds).cast("int"))
    per = ranged.groupBy("_range").agg(F.count("*").alias("n"), F.min("_k").alias("lo"), F.max("_k").alias("hi")).collect()  # at most 2 * BOUNDS rows
    ranges = spark.createDataFrame([(r["_range"], r["lo"], float(r["hi"] - r["lo"]), -(-r["n"] // each)) for r in per], "_range int, _lo long, _span double, _m long")
    ahead = (F.col("_k").cast("decimal(20,0)") - F.col("_lo").cast("decimal(20,0)")).cast("double")
    inside = F.when(F.col("_span") > 0, ahead / (F.col("_span") + 1)).otherwise(F.col("_t") / F.lit(2.0**64) + 0.5)
    part = F.greatest(F.lit(0), F.least(F.col("_m") - 1, F.floor(inside * F.col("_m"))))
    placed = ranged.join(F.broadcast(ranges), "_range").withColumn("bucket", F.shiftleft(F.col("_range").cast("long"), 32) + part).drop("_range", "_lo", "_span", "_m")
    heads = sorted((r["bucket"], r["m"]["_k"], r["m"]["_t"]) for r in placed.groupBy("bucket").agg(F.min(F.struct("_k", "_t")).alias("m")).collect())
    before = spark.createDataFrame([(b, x, t, heads[i - 1][0]) for i, (b, x, t) in enumerate(heads)], "bucket long, _k long, _t long, _before long")
    # of the rows that share a bucket's first id and text each is sent, the text is the same
    both = placed.join(small(before, len(heads)), ["bucket", "_k", "_t"], "left")
    own, guest = F.struct("bucket", F.lit(0).alias("guest")), F.struct(F.col("_before").alias("bucket"), F.lit(1).alias("guest"))
    at = F.explode(F.when(F.col("_before").isNull(), F.array(own)).otherwise(F.array(own, guest)))
    both = both.select("doc_id", "text", "_k", "_t", at.alias("_at")).select("doc_id", "text", "_k", "_t", "_at.bucket", "_at.guest")
    return both.repartition(max(1, len(heads)), "bucket").sortWithinPartitions("bucket", "guest", "_k", "_t", "text").drop("_k", "_t")


def compare(docs: DataFrame) -> DataFrame:
    """A row for each document: doc_id, n_chars, edited_sha256, fingerprint, edited_fingerprint, near_edited, near_next,
    and the exact common prefixes with the edited text and the next document (same_edited, same_next).

    The edited text: the last quarter (floor) of the code points replaced by the first as many of the next document.
    """
    schema = docs.select("doc_id").schema
    for name, kind in (("n_chars", "long"), ("edited_sha256", "string"), ("fingerprint", "string"), ("edited_fingerprint", "string"), ("near_edited", "double"), ("near_next", "double"), ("same_edited", "long"), ("same_next", "long")):
        schema = schema.add(name, kind)

    def known(doc_id: object, text: str) -> tuple:
        code = points(text)
        arrays = Prefixes(code)
        return doc_id, text, code, arrays, fingerprint(code, arrays)

    def run(batches: Iterator[pa.RecordBatch]) -> Iterator[pa.RecordBatch]:
        held, bucket = None, None
        for batch in batches:
            out = []
            for doc_id, text, b, guest in zip(*(batch.column(i) for i in range(4)), strict=True):
                if guest.as_py() and held is None:
                    continue
                new = known(doc_id.as_py(), text.as_py())
                if held is not None and bucket == b.as_py():
                    own_id, own, code, arrays, print_ = held
                    cut = len(code) - len(code) // 4
                    edited = own[:cut] + new[1][: len(code) // 4]
                    changed = points(edited)
                    edit = Prefixes(changed)
                    edit_print = fingerprint(changed, edit)
                    out.append((own_id, len(code), hashlib.sha256(edited.encode()).hexdigest(), print_, edit_print, likeness(print_, edit_print), likeness(print_, new[4]), arrays.extension(0, edit, 0), arrays.extension(0, new[3], 0)))
                held, bucket = (None if guest.as_py() else new), b.as_py()
            if out:
                cols = list(zip(*out, strict=True))
                kinds = [batch.schema.field(0).type, pa.int64(), pa.string(), pa.string(), pa.string(), pa.float64(), pa.float64(), pa.int64(), pa.int64()]
                yield pa.RecordBatch.from_arrays([pa.array(c, k) for c, k in zip(cols, kinds, strict=True)], names=schema.names)

    return with_successors(docs).select("doc_id", "text", "bucket", "guest").mapInArrow(run, schema)
