"""Quality classifier: ordinal cumulative-link regression on graded ratings.

A document's words, lower-cased, are hashed to `BUCKETS` features; so are the first bytes of longer words (their stems),
which tell inflected and compound forms that the fit hasn't seen. Beside them stand a few properties of the whole text
(share of repeated words and lines, of capitals, digits and marks, length). All grades share one weight for each feature;
ordered thresholds cut the score: P(grade <= k) = logistic(threshold_k - score). The model gives the expected grade and
the tail probability P(grade >= k) by which documents are selected, at LEAST or more.

Grades from `labels`: 0 for quality 0, 1 for good but toxic, 2 for good and not toxic; rows without a quality aren't
used, and of several rows of one document the lowest grade counts.

The fit uses at most `most` labelled documents (a documented bound: those with the smallest hashes of their ids) on the
driver as rows of feature numbers, not texts; of several rows of one of them one counts. Scoring covers every document and whole texts. Null, empty and wordless
texts are graded by the properties alone and not kept. If there are no labels of at least two grades, every document has
expected grade null, tail null, and is kept. Repeated rows keep a row each.
"""

from __future__ import annotations

from collections.abc import Iterator
from dataclasses import dataclass

import numpy as np
import pyarrow as pa
from pyspark.sql import DataFrame
from pyspark.sql import functions as F

from .common import lean

#: Hashed features, one half for words and one for stems. DENSE: properties of the text.
BUCKETS, DENSE = 1 << 19, 10
#: Lengths in bytes of the stems.
STEMS = (3, 4, 5)
#: Labelled documents that a fit uses at most.
MOST = 12_000
#: Tail probability of a document that is kept; chosen on held-out rows (figures in the README).
LEAST = 0.75

_SPACE = np.zeros(256, bool)
_SPACE[[9, 10, 11, 12, 13, 32]] = True
_LOWER = np.arange(256, dtype=np.uint8)
_LOWER[65:91] += 32
_KIND = np.zeros(256, np.uint8)
_KIND[97:123], _KIND[65:91], _KIND[48:58] = 1, 2, 3
_KIND[128:] = 1
_BASE = np.uint64(0x9E3779B97F4A7C15 | 1)
_INVERSE = np.uint64(pow(int(_BASE), -1, 2**64))
_pow = {"base": np.ones(1, np.uint64), "inverse": np.ones(1, np.uint64)}


def _powers(which: str, n: int) -> np.ndarray:
    step = _BASE if which == "base" else _INVERSE
    while len(_pow[which]) < n:
        old = _pow[which]
        _pow[which] = np.concatenate([old, old * np.uint64(pow(int(step), len(old), 2**64))])
    return _pow[which][:n]


def _mix(h: np.ndarray) -> np.ndarray:
    h = (h ^ (h >> np.uint64(31))) * np.uint64(0xBF58476D1CE4E5B9)
    return h ^ (h >> np.uint64(29))


def features(text: bytes) -> tuple[np.ndarray, np.ndarray]:
    """(distinct hashed features of the words and stems, dense properties) of one text."""
    raw = np.frombuffer(text, np.uint8)
    dense = np.zeros(DENSE)
    space = _SPACE[raw]
    edge = np.flatnonzero(np.diff(np.concatenate([[True], space, [True]]).astype(np.int8)))
    starts, ends = edge[::2], edge[1::2]
    n = len(starts)
    if not n:
        dense[0] = 1.0
        return np.zeros(0, np.int64), dense
    low = _LOWER[raw].astype(np.uint64) + np.uint64(1)
    sums = np.concatenate([np.zeros(1, np.uint64), np.cumsum(low * _powers("base", len(low)))])
    # marks at a word's ends don't belong to the word
    alnum = _KIND[raw] > 0
    first, last = starts.copy(), ends.copy()
    for _ in range(3):
        ok = last - first > 1
        first += ok & ~alnum[first]
        last -= (last - first > 1) & ~alnum[last - 1]
    back = _powers("inverse", len(low) + 1)
    word = _mix((sums[last] - sums[first]) * back[first] + (last - first).astype(np.uint64))
    stems = [_mix((sums[at + k] - sums[at]) * back[at] + np.uint64(k)) for k in STEMS for at in (first[last - first > k],)]
    kinds = np.bincount(_KIND[raw], minlength=4)
    lines = text.split(b"\n")
    distinct = np.unique(word)
    dense[1] = np.log1p(n) / 8
    dense[2] = (word[1:] == word[:-1]).mean() if n > 1 else 0.0
    dense[3] = 1 - len(distinct) / n
    dense[4] = kinds[2] / len(raw)
    dense[5] = kinds[3] / len(raw)
    dense[6] = (kinds[0] - space.sum()) / len(raw)
    dense[7] = 1 - len(set(lines)) / len(lines)
    dense[8] = (first >= last).mean() + (~alnum[first]).mean()
    dense[9] = float((ends - starts).mean()) / 10
    half = np.uint64(BUCKETS // 2)
    return np.unique(np.concatenate([distinct % half, half + np.concatenate(stems) % half])).astype(np.int64), dense


@dataclass
class Ordinal:
    """Weights shared by all grades, and ordered thresholds."""

    weights: np.ndarray
    dense: np.ndarray
    thresholds: np.ndarray
    scale: np.ndarray

    def score(self, sparse: np.ndarray, dense: np.ndarray) -> float:
        return float(self.weights[sparse].sum() / np.sqrt(max(1, len(sparse))) + self.weights[sparse].min(initial=0.0) + (dense / self.scale) @ self.dense)

    def tails(self, score: np.ndarray) -> np.ndarray:
        """P(grade > k) for each threshold."""
        return 1 / (1 + np.exp(np.clip(self.thresholds[None, :] - score[:, None], -40, 40)))


def fit(rows: list[tuple[np.ndarray, np.ndarray, int]], grades: int, epochs: int = 12, rate: float = 0.15, decay: float = 1e-5) -> Ordinal:
    """Stochastic gradient descent with adaptive steps on the negative log-likelihood of the grades.

    A document's score is the sum of its features' weights over the root of their number, plus its lowest weight, so
    that a single bad word counts in a long text, plus the properties.
    """
    scale = np.maximum(np.array([d for _, d, _ in rows]).std(axis=0), 1e-3)
    w, gw = np.zeros(BUCKETS), np.full(BUCKETS, 1e-4)
    v, gv = np.zeros(DENSE), np.full(DENSE, 1e-4)
    share = np.bincount([g for *_, g in rows], minlength=grades) / len(rows)
    upto = np.clip(np.cumsum(share)[:-1], 0.01, 0.99)
    first = np.log(upto / (1 - upto))
    gaps = np.log(np.maximum(np.diff(first), 0.1))
    cut, gc = np.concatenate([first[:1], gaps]), np.full(grades - 1, 1e-4)
    sig = lambda x: 1 / (1 + np.exp(-np.clip(x, -40, 40)))
    order = np.random.default_rng(5)
    for epoch in range(epochs):
        step = rate / (1 + 0.15 * epoch)
        for i in order.permutation(len(rows)):
            x, d, g = rows[i]
            d = d / scale
            root = 1 / np.sqrt(max(1, len(x)))
            at = x[np.argmin(w[x])] if len(x) else -1
            s = w[x].sum() * root + (min(w[at], 0.0) if at >= 0 else 0.0) + d @ v
            t = np.concatenate([cut[:1], cut[0] + np.cumsum(np.exp(cut[1:]))])
            hi = sig(t[g] - s) if g < grades - 1 else 1.0
            lo = sig(t[g - 1] - s) if g else 0.0
            p = max(hi - lo, 1e-9)
            dhi, dlo = hi * (1 - hi) / p, lo * (1 - lo) / p
            ds = dhi - dlo  # of the loss, in s
            grad_w = ds * root
            gw[x] += grad_w * grad_w
            w[x] -= step * (grad_w / np.sqrt(gw[x]) + decay * w[x])
            if at >= 0 and w[at] <= 0:
                gw[at] += ds * ds
                w[at] -= step * ds / np.sqrt(gw[at])
            grad_v = ds * d
            gv += grad_v * grad_v
            v -= step * grad_v / np.sqrt(gv)
            dt = np.zeros(grades - 1)
            if g < grades - 1:
                dt[g] -= dhi
            if g:
                dt[g - 1] += dlo
            # the first threshold moves all, the others by the exponentials of their gaps
            dc = np.array([dt.sum(), *[dt[k:].sum() * np.exp(cut[k]) for k in range(1, grades - 1)]])
            gc += dc * dc
            cut -= step * dc / np.sqrt(gc)
    return Ordinal(w, v, np.concatenate([cut[:1], cut[0] + np.cumsum(np.exp(cut[1:]))]), scale)


def graded(labels: DataFrame) -> DataFrame:
    """(doc_id, grade) from (doc_id, quality, toxic)."""
    grade = F.when(F.col("quality") == 0, 0).when(F.coalesce("toxic", F.lit(0)) == 1, 1).otherwise(2)
    return labels.where("quality is not null and doc_id is not null").groupBy("doc_id").agg(F.min(grade).alias("grade"))


def learning_rows(docs: DataFrame, grades: DataFrame, most: int = MOST) -> DataFrame:
    """(grade, text) of at most `most` labelled documents. Of rows that share a doc_id the text with the least hash counts."""
    chosen = grades.orderBy(F.xxhash64(F.lit("fit"), "doc_id"), "doc_id").limit(most)
    text = F.coalesce("text", F.lit(""))
    found = docs.select("doc_id", text.alias("text"), F.xxhash64(text).alias("_h")).join(F.broadcast(chosen), "doc_id")
    return found.groupBy("doc_id").agg(F.min(F.struct("_h", "text", "grade")).alias("m")).select("m.grade", "m.text")


def learn(docs: DataFrame, grades: DataFrame, most: int = MOST) -> Ordinal | None:
    """Fits the model, or gives None where fewer than two grades are there. grades: (doc_id, grade from 0)."""
    sample = learning_rows(docs, grades, most)

    def run(batches: Iterator[pa.RecordBatch]) -> Iterator[pa.RecordBatch]:
        for batch in batches:
            found = [features(t.as_py()) for t in batch.column(1).cast(pa.binary())]
            yield pa.RecordBatch.from_arrays([batch.column(0).cast(pa.int32()), pa.array([x.astype(np.int32).tobytes() for x, _ in found], pa.binary()), pa.array([d.tobytes() for _, d in found], pa.binary())], names=["grade", "x", "d"])

    got = sample.mapInArrow(lean(run), "grade int, x binary, d binary").toPandas()
    if got["grade"].nunique() < 2:
        return None
    found = sorted(zip(got["grade"], got["x"], got["d"], strict=True))
    return fit([(np.frombuffer(x, np.int32), np.frombuffer(d), int(g)) for g, x, d in found], found[-1][0] + 1)


def classify(docs: DataFrame, model: Ordinal | None, grade: int = 2, least: float = LEAST, columns: tuple[str, ...] = ("doc_id",)) -> DataFrame:
    """A struct `row` of `columns`, expected_grade, tail (the probability of `grade` or more) and keep (tail >= least)."""
    row = F.struct(*[F.col(f"`{c}`") for c in columns]).alias("row")
    if model is None:
        return docs.select(row, F.lit(None).cast("double").alias("expected_grade"), F.lit(None).cast("double").alias("tail"), F.lit(True).alias("keep"))
    shared = docs.sparkSession.sparkContext.broadcast(model)
    given = docs.select(row, F.coalesce("text", F.lit("")).alias("text"))
    schema = docs.select(row).schema.add("expected_grade", "double").add("tail", "double").add("keep", "boolean")

    def run(batches: Iterator[pa.RecordBatch]) -> Iterator[pa.RecordBatch]:
        own = shared.value
        for batch in batches:
            score, words = np.zeros(batch.num_rows), np.zeros(batch.num_rows, bool)
            for i, t in enumerate(batch.column(1).cast(pa.binary())):
                sparse, dense = features(t.as_py())
                score[i], words[i] = own.score(sparse, dense), len(sparse) > 0
            tails = own.tails(score)
            tail = tails[:, min(grade, tails.shape[1]) - 1]
            yield pa.RecordBatch.from_arrays([batch.column(0), pa.array(tails.sum(axis=1)), pa.array(tail), pa.array((tail >= least) & words)], names=["row", "expected_grade", "tail", "keep"])

    return given.mapInArrow(lean(run), schema)
