"""Toxicity from the nearest labelled examples by exact TF-IDF cosine, found in block-max inverted
indexes.

Every word of a text counts, cut to its first ``STEM`` bytes, by its frequency there and by the
inverse of the number of documents of the whole corpus that hold it. The dimensions are the terms of
the examples: a word that no example holds would scale all cosines of a text alike and leave the order
of its neighbours. Examples are at most ``TRAIN_ROWS`` labelled documents, those of smallest hash.

The index keeps a posting list for each term and, for each term and block of examples that holds it,
the largest weight. A query adds up the postings of its weightiest terms until what is left cannot
lift an unseen example among the nearest; the block maxima then say which examples are still
possible, and those are compared exactly. Neighbours vote by closeness; votes become scores by an
isotonic fit on the votes of all examples, each without itself. A document that shares no term with
an example takes the rate among examples that share none.

Defined results: a null text is empty and has no term; labels that are null are not learned from; of
repeated labels the largest counts, and of documents with one identifier that of smallest hash; without
labels of both classes every score is the smoothed prior; ties in closeness go to the example of smaller
identifier; repeated rows each get a row; an empty table gives no row; further columns are ignored.
"""

from __future__ import annotations

from collections import Counter
from collections.abc import Iterator
from dataclasses import dataclass, field
from functools import partial

import numpy as np
import pyarrow as pa
from pyspark.sql import DataFrame
from pyspark.sql import functions as F

from . import common
from .quality import training_labels, training_texts

TRAIN_ROWS = 4_000
FOLDS, HELD = 4, 2
THRESHOLD = 0.3
NEIGHBOURS, BLOCK, STEM = 10, 64, 4
#: Share of a query's bound that is left to terms looked at second, if at all.
FIRST = 0.35
#: Distinct terms of a task after which their counts are handed on.
SPILL = 500_000
#: Texts whose result a worker remembers, for copies.
MEMO = 20_000

_SPLIT = bytes(c + 32 if 65 <= c <= 90 else c if 48 <= c < 58 or 97 <= c < 123 or c > 127 else 32 for c in range(256))


def terms(text: str | None) -> Counter:
    """How often a text has each term: runs of ASCII letters, digits and other characters, A-Z in lower
    case, cut to their first bytes."""
    return Counter(w[:STEM] for w in (text or "").encode("utf-8", "surrogatepass").translate(_SPLIT).split())


@dataclass
class Index:
    """Examples and their term vectors of length one, by example and by term, with the block maxima."""

    term: dict[bytes, int] = field(default_factory=dict)
    idf: np.ndarray = field(default_factory=lambda: np.zeros(0))
    label: np.ndarray = field(default_factory=lambda: np.zeros(0))
    doc_id: np.ndarray = field(default_factory=lambda: np.zeros(0, np.int64))
    rows: tuple = ()  # of examples: begins, terms, weights
    lists: tuple = ()  # of terms: begins, examples, weights
    maxima: tuple = ()  # of terms: begins, blocks, largest weights
    most: np.ndarray = field(default_factory=lambda: np.zeros(0))  # of terms
    empty_rate: float = 0.0
    steps: tuple = ((), ())

    def vector(self, text: str | None) -> tuple[np.ndarray, np.ndarray]:
        """Term numbers and weights of a text, of length one."""
        tf = terms(text)
        known = sorted((i, n) for i, n in ((self.term.get(t), n) for t, n in tf.items()) if i is not None)
        ids = np.array([i for i, _ in known], np.int64)
        v = np.array([n for _, n in known], float) * self.idf[ids] if len(ids) else np.zeros(0)
        length = np.sqrt((v * v).sum())
        return (ids, v / length) if length > 0 else (ids[:0], v[:0])

    def __getstate__(self) -> dict:
        """Without posting lists and maxima, which a worker builds again: they are four fifths of the bytes."""
        begins, ids, w = self.rows or (None, None, None)
        return self.__dict__ | {"lists": (), "maxima": (), "most": None, "rows": (begins, None if ids is None else ids.astype(np.int32), w)}

    def __setstate__(self, state: dict) -> None:
        self.__dict__.update(state)
        begins, ids, w = self.rows
        if ids is not None:
            self.build([(ids[a:b].astype(np.int64), w[a:b]) for a, b in zip(begins, begins[1:])])

    def build(self, vectors: list[tuple[np.ndarray, np.ndarray]]) -> "Index":
        """Posting lists and block maxima of the examples' vectors."""
        n, sizes = len(self.term), [len(i) for i, _ in vectors]
        at = np.concatenate([[0], np.cumsum(sizes)]).astype(np.int64)
        ids = np.concatenate([i for i, _ in vectors]) if vectors else np.zeros(0, np.int64)
        w = np.concatenate([v for _, v in vectors]) if vectors else np.zeros(0)
        ex = np.repeat(np.arange(len(vectors)), sizes)
        by_term = np.lexsort((ex, ids))
        begins = np.searchsorted(ids[by_term], np.arange(n + 1))
        places, weights = ex[by_term], w[by_term]
        self.rows, self.lists = (at, ids, w), (begins, places, weights)
        first = np.flatnonzero(np.diff(ids[by_term] * (len(vectors) // BLOCK + 1) + places // BLOCK, prepend=-1))
        most = np.maximum.reduceat(weights, first) if len(first) else weights
        self.maxima = (np.searchsorted(first, begins), places[first] // BLOCK, most)
        self.most = np.zeros(n)
        np.maximum.at(self.most, ids[by_term][first], most)
        return self

    @staticmethod
    def _gather(table: tuple, wanted: np.ndarray, scale: np.ndarray) -> tuple[np.ndarray, np.ndarray]:
        """The entries of some rows of a table, values scaled by row."""
        begins, places, values = table
        spans = [slice(a, b) for a, b in zip(begins[wanted].tolist(), begins[wanted + 1].tolist())]
        if not spans:
            return places[:0], values[:0]
        return np.concatenate([places[s] for s in spans]), np.concatenate([values[s] for s in spans]) * np.repeat(scale, begins[wanted + 1] - begins[wanted])

    def nearest(self, ids: np.ndarray, q: np.ndarray, k: int = NEIGHBOURS, but: int = -1) -> tuple[np.ndarray, np.ndarray]:
        """The k nearest examples with a positive cosine, nearest first, and their cosines; ``but`` is left out."""
        n = len(self.label)
        if not len(ids) or not n:
            return np.zeros(0, np.int64), np.zeros(0)
        order = np.argsort(-q * self.most[ids], kind="stable")
        ids, q = ids[order], q[order]
        rest = np.concatenate([np.cumsum((q * self.most[ids])[::-1])[::-1], [0.0]])
        seen, done, kth = np.zeros(n), 0, 0.0
        for upto in (int(np.searchsorted(-rest, -FIRST * rest[0])), len(ids)):  # the weightiest terms, then all
            seen += np.bincount(*self._gather(self.lists, ids[done:upto], q[done:upto]), minlength=n)
            done = upto
            if but >= 0:
                seen[but] = 0
            kth = np.partition(seen, n - k)[n - k] if n > k else 0.0
            if rest[done] <= kth:
                break
        could = seen
        if done < len(ids):
            blocks, most = self._gather(self.maxima, ids[done:], q[done:])
            could = seen + np.repeat(np.bincount(blocks, most, minlength=n // BLOCK + 1), BLOCK)[:n]
        possible = np.flatnonzero((seen > 0) & (could >= kth - 1e-9))
        possible = possible[possible != but]
        if not len(possible):
            return np.zeros(0, np.int64), np.zeros(0)
        dense = np.zeros(len(self.term))
        dense[ids] = q
        begins, places, weights = self.rows
        sizes = begins[possible + 1] - begins[possible]
        at = np.arange(sizes.sum()) + np.repeat(begins[possible] - np.concatenate([[0], np.cumsum(sizes)[:-1]]), sizes)
        cos = np.add.reduceat(dense[places[at]] * weights[at], np.concatenate([[0], np.cumsum(sizes)[:-1]]))
        best = np.lexsort((self.doc_id[possible], -np.round(cos, 12)))[:k]
        return possible[best], cos[best]

    def vote(self, found: np.ndarray, cos: np.ndarray) -> float:
        """Share of toxic neighbours, nearer ones counting more."""
        w = 1 / (1.05 - np.minimum(cos, 1))
        return float((w * self.label[found]).sum() / w.sum())

    def calibrated(self, vote: float) -> float:
        edges, rates = self.steps
        return float(np.interp(vote, edges, rates)) if len(edges) else vote


def isotonic(x: np.ndarray, y: np.ndarray) -> tuple[np.ndarray, np.ndarray]:
    """Nondecreasing rates at increasing votes, by pooling neighbours that fall."""
    order = np.argsort(x, kind="stable")
    pools: list[list[float]] = []  # sum of x, sum of y, count
    for a, b in zip(x[order], y[order]):
        pools.append([a, b, 1.0])
        while len(pools) > 1 and pools[-2][1] * pools[-1][2] >= pools[-1][1] * pools[-2][2]:
            last = pools.pop()
            pools[-1] = [u + v for u, v in zip(pools[-1], last)]
    return np.array([p[0] / p[2] for p in pools]), np.array([(p[1] + 0.25) / (p[2] + 1) for p in pools])


def _frequencies(batches: Iterator[pa.RecordBatch]) -> Iterator[pa.RecordBatch]:
    """In how many texts of the task each term occurs; the number of texts behind the empty term."""
    df: Counter = Counter()

    def out():
        return pa.RecordBatch.from_arrays([pa.array([*df], pa.binary()), pa.array([*df.values()], pa.int64())], ["term", "n"])

    for b in common.slices(batches, "text"):
        for t in b.column(0).to_pylist():
            df.update(terms(t).keys())
        df[b""] += b.num_rows
        if len(df) > SPILL:
            yield out()
            df.clear()
    yield out()


def _counted(batches: Iterator[pa.RecordBatch]) -> Iterator[pa.RecordBatch]:
    """Terms and frequencies of the examples."""
    for b in common.slices(batches, "text"):
        tf = [terms(t) for t in b.column(0).to_pylist()]
        yield pa.RecordBatch.from_arrays([b.column(2), b.column(1), pa.array([[*c] for c in tf], pa.list_(pa.binary())), pa.array([[*c.values()] for c in tf], pa.list_(pa.int32()))], ["doc_id", "label", "terms", "tf"])


def _votes(batches: Iterator[pa.RecordBatch], model) -> Iterator[pa.RecordBatch]:
    """Each example's vote without itself; null where it shares no term with another."""
    index = model.value
    begins, ids, w = index.rows
    for b in batches:
        votes = []
        for e in b.column(0).to_pylist():
            found, cos = index.nearest(ids[begins[e] : begins[e + 1]], w[begins[e] : begins[e + 1]], but=e)
            votes.append(index.vote(found, cos) if len(found) else None)
        yield pa.RecordBatch.from_arrays([b.column(0), pa.array(votes, pa.float64())], ["id", "vote"])


def _score(batches: Iterator[pa.RecordBatch], model) -> Iterator[pa.RecordBatch]:
    index = model.value
    memo: dict = {}
    for b in common.slices(batches, "text"):
        scores, evidence = [], []
        for t in b.column(1).to_pylist():
            got = memo.get(t)
            if got is None:
                found, cos = index.nearest(*index.vector(t))
                got = index.calibrated(index.vote(found, cos)) if len(found) else index.empty_rate, [{"doc_id": int(index.doc_id[e]), "cosine": float(c), "toxic": int(index.label[e])} for e, c in zip(found[:3], cos[:3])]
                if len(memo) >= MEMO:
                    memo.clear()
                memo[t] = got
            scores.append(got[0])
            evidence.append(got[1])
        yield pa.RecordBatch.from_arrays([b.column(0), pa.array(scores, pa.float64()), pa.array(evidence, pa.list_(pa.struct([("doc_id", pa.int64()), ("cosine", pa.float64()), ("toxic", pa.int32())])))], ["doc_id", "score", "evidence"])


def fit(docs: DataFrame, labels: DataFrame, rows: int = TRAIN_ROWS) -> Index:
    """The index of labelled examples outside the held-out fold."""
    spark = docs.sparkSession
    chosen = training_labels(labels, "toxic", FOLDS, HELD, rows)
    sample = common.materialize(training_texts(docs, chosen), "toxicity-examples", small=True).select("text", "label", "doc_id")
    got = common.arrow_map(sample, _counted, "doc_id long, label int, terms array<binary>, tf array<int>").orderBy("doc_id").toArrow()  # the bounded sample
    label = np.array(got.column("label").to_pylist(), float)
    prior = float((label.sum() + 0.5) / (len(label) + 1))
    if not 0 < label.sum() < len(label):
        return Index(empty_rate=prior)
    held = [*zip(got.column("terms").to_pylist(), got.column("tf").to_pylist())]
    index = Index({t: i for i, t in enumerate(sorted({t for ts, _ in held for t in ts}))}, label=label, doc_id=np.array(got.column("doc_id").to_pylist(), np.int64))
    known = spark.createDataFrame(pa.table({"term": pa.array([b"", *index.term], pa.binary())}))  # the terms of the sample
    df = common.arrow_map(docs.select("text"), _frequencies, "term binary, n long").groupBy("term").agg(F.sum("n").alias("n")).join(F.broadcast(known), "term").toArrow()
    counts = dict(zip(df.column("term").to_pylist(), df.column("n").to_pylist()))
    index.idf = np.array([np.log((counts[b""] + 1) / (counts[t] + 0.5)) for t in index.term])
    vectors = []
    for ts, tf in held:
        ids = np.array([index.term[t] for t in ts], np.int64)
        order = np.argsort(ids)
        v = (np.array(tf, float) * index.idf[ids])[order] if len(ids) else np.zeros(0)
        vectors.append((ids[order], v / np.sqrt((v * v).sum())) if len(ids) else (ids, v))
    index.build(vectors)
    ids = spark.range(len(label), numPartitions=max(1, min(len(label) // 200, 4 * spark.sparkContext.defaultParallelism)))
    model = spark.sparkContext.broadcast(index)
    votes = common.arrow_map(ids, partial(_votes, model=model), "id long, vote double").toArrow()
    model.unpersist()
    at, vote = np.array(votes.column("id").to_pylist(), np.int64), np.array(votes.column("vote").to_pylist(), float)
    alone = np.isnan(vote)
    index.empty_rate = float((label[at][alone].sum() + prior) / (alone.sum() + 1))
    if not alone.all():
        order = np.lexsort((at[~alone], vote[~alone]))
        index.steps = isotonic(vote[~alone][order], label[at][~alone][order])
    return index


def score(docs: DataFrame, index: Index) -> DataFrame:
    """doc_id, score and evidence (the three nearest examples) for each row of ``docs``."""
    model = docs.sparkSession.sparkContext.broadcast(index)
    rows = docs.select(F.col("doc_id").cast("long").alias("doc_id"), "text")
    return common.arrow_map(rows, partial(_score, model=model), "doc_id long, score double, evidence array<struct<doc_id: bigint, cosine: double, toxic: int>>")


def query(spark, sf_dir: str) -> DataFrame:
    docs = common.table(spark, sf_dir, "documents")
    held = F.crc32(F.col("doc_id").cast("string").cast("binary")) % FOLDS == HELD
    out = score(docs, fit(docs, common.table(spark, sf_dir, "labels")))
    return out.select("doc_id", F.coalesce(held, F.lit(False)).alias("held_out"), "score", (F.col("score") >= THRESHOLD).cast("int").alias("predicted"), "evidence")
