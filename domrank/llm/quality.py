"""Quality classifier: histogram gradient-boosted trees over statistics of whole texts.

The trees are fitted on at most ``TRAIN_ROWS`` labelled documents, those of smallest hash; only
their statistics reach the driver. Scoring reads every whole text once.

Defined results: a null text is empty (statistics of no words) and is scored like any other; labels
that are null are not learned from; of repeated labels the largest counts; without labels of both
classes every score is the smoothed prior; repeated rows each get a row; an empty table gives no
row; further columns are ignored.
"""

from __future__ import annotations

import zlib
from collections import Counter
from collections.abc import Iterator
from functools import partial

import numpy as np
import pyarrow as pa
from pyspark.sql import DataFrame
from pyspark.sql import functions as F

from . import common, gbdt

#: Labelled documents the trees are fitted on.
TRAIN_ROWS = 12_000
FOLDS, HELD = 5, 0
THRESHOLD = 0.3

_KIND = np.zeros(256, np.int64)  # 0 other, 1 letter, 2 capital, 3 digit, 4 space, 5 punctuation, 6 symbol, 7 not ASCII
for _b in range(256):
    _c = chr(_b)
    _KIND[_b] = 7 if _b > 127 else 1 if _c.islower() else 2 if _c.isupper() else 3 if _c.isdigit() else 4 if _c in " \t\n\r\v\f" else 5 if _c in ".,;:!?'\"-()" else 6 if 32 < _b < 127 else 0
FEATURES = (
    "log_bytes", "log_words", "word_length", "longest_word", "distinct_words", "top_word", "top3_words", "repeats_previous", "once_words",
    "letters", "capitals", "digits", "spaces", "punctuation", "symbols", "not_ascii", "other_bytes", "entropy",
    "lines", "line_length", "distinct_lines", "ended_lines", "symbol_words", "digit_words", "compression",
)


def statistics(text: str | None) -> list[float]:
    """FEATURES of one whole text."""
    raw = (text or "").encode("utf-8", "surrogatepass")
    n = len(raw)
    words = raw.split()
    m = len(words)
    if not n:
        return [0.0] * len(FEATURES)
    counts = np.bincount(np.frombuffer(raw, np.uint8), minlength=256)
    kinds = np.bincount(_KIND, counts, 8) / n
    p = counts[counts > 0] / n
    freq = Counter(words)
    top = [c for _, c in freq.most_common(3)]
    lines = [x for x in raw.split(b"\n") if x.strip()]
    w = max(m, 1)
    tails = bytes(x[-1] for x in words)
    odd = sum(tails.count(c) for c in b"#$%&*<>{}[]|\\^~=_@")
    return [
        np.log1p(n), np.log1p(m), (n - counts[32] - counts[10]) / w, float(max(map(len, words), default=0)), len(freq) / w, (top[0] if top else 0) / w, sum(top) / w,
        sum(map(bytes.__eq__, words, words[1:])) / w, sum(1 for c in freq.values() if c == 1) / max(len(freq), 1),
        kinds[1], kinds[2], kinds[3], kinds[4], kinds[5], kinds[6], kinds[7], kinds[0], float(-(p * np.log(p)).sum()),
        float(len(lines)), n / max(len(lines), 1), len(set(lines)) / max(len(lines), 1), sum(x.rstrip()[-1:] in b".!?:\"" for x in lines) / max(len(lines), 1),
        odd / w, sum(48 <= c < 58 for c in tails) / w, len(zlib.compress(raw[:4096], 1)) / min(n, 4096) if n <= 4096 else _compression(raw),
    ]


def _compression(raw: bytes) -> float:
    """Compressed share of a whole text, in pieces of 32 KB."""
    return sum(len(zlib.compress(raw[i : i + 32768], 1)) for i in range(0, len(raw), 32768)) / len(raw)


def _features(batches: Iterator[pa.RecordBatch]) -> Iterator[pa.RecordBatch]:
    for b in common.slices(batches, "text"):
        x = [statistics(t) for t in b.column(0).to_pylist()]
        yield pa.RecordBatch.from_arrays([b.column(1), pa.array(x, pa.list_(pa.float64()))], ["label", "x"])


def _scores(batches: Iterator[pa.RecordBatch], at: int, model, names: list[str]) -> Iterator[pa.RecordBatch]:
    forest = model.value
    for b in common.slices(batches, "text"):
        x = np.array([statistics(t) for t in b.column(at).to_pylist()], float).reshape(b.num_rows, len(FEATURES))
        yield pa.RecordBatch.from_arrays([*b.columns, pa.array(forest.probability(x))], names)


def training_labels(labels: DataFrame, column: str, folds: int, held: int, rows: int) -> DataFrame:
    """At most ``rows`` labels (doc_id, label) outside the held-out fold, those of smallest hash."""
    known = labels.select(F.col("doc_id").cast("long").alias("doc_id"), F.col(column).cast("int").alias("label")).where("doc_id is not null and label is not null")
    learn = known.where(F.crc32(F.col("doc_id").cast("string").cast("binary")) % folds != held).groupBy("doc_id").agg(F.max("label").alias("label"))
    return learn.orderBy(F.xxhash64("doc_id"), "doc_id").limit(rows)


def training_texts(docs: DataFrame, chosen: DataFrame) -> DataFrame:
    """doc_id, text, label of the chosen labels' documents; of rows with one identifier the text of
    smallest hash, so there are no more rows than labels and they do not depend on the order of rows."""
    rows = docs.select(F.col("doc_id").cast("long").alias("doc_id"), "text").join(F.broadcast(chosen), "doc_id")
    return rows.groupBy("doc_id").agg(F.min_by("text", F.struct(F.xxhash64("text"), "text")).alias("text"), F.first("label").alias("label"))


def fit(docs: DataFrame, labels: DataFrame, rows: int = TRAIN_ROWS, column: str = "quality", folds: int = FOLDS, held: int = HELD) -> gbdt.Forest:
    """Trees fitted on labelled documents outside the held-out fold."""
    chosen = training_labels(labels, column, folds, held, rows)  # at most ``rows`` rows of two numbers
    texts = training_texts(docs, chosen).select("text", "label")
    got = common.arrow_map(texts, _features, "label int, x array<double>").toArrow()
    x = np.array(got.column("x").to_pylist(), float).reshape(got.num_rows, len(FEATURES))
    y = np.array(got.column("label").to_pylist(), float)
    order = np.lexsort((*x.T, y))  # rows come in any order
    return gbdt.fit(x[order], y[order])


def scored(docs: DataFrame, forest: gbdt.Forest, name: str = "score") -> DataFrame:
    """``docs`` with a score from 0 to 1 for its whole ``text`` in a column of that name."""
    model = docs.sparkSession.sparkContext.broadcast(forest)
    schema = ", ".join(f"`{f.name}` {f.dataType.simpleString()}" for f in docs.schema)
    return common.arrow_map(docs, partial(_scores, at=docs.columns.index("text"), model=model, names=[*docs.columns, name]), f"{schema}, `{name}` double")


def classify(docs: DataFrame, labels: DataFrame) -> DataFrame:
    """doc_id, held_out, score, predicted for each row of ``docs``."""
    rows = docs.select(F.col("doc_id").cast("long").alias("doc_id"), "text")
    held = F.crc32(F.col("doc_id").cast("string").cast("binary")) % FOLDS == HELD
    out = scored(rows, fit(docs, labels))
    return out.select("doc_id", F.coalesce(held, F.lit(False)).alias("held_out"), "score", (F.col("score") >= THRESHOLD).cast("int").alias("predicted"))


def query(spark, sf_dir: str) -> DataFrame:
    return classify(common.table(spark, sf_dir, "documents"), common.table(spark, sf_dir, "labels"))
