"""Token counts without token ids: pieces are counted once per distinct pre-token, and each
document sums the counts of its pre-tokens.

A pre-token here is what stands between single spaces, a whole number of the tokeniser's own
pre-tokens (see ``tokens``). Distinct pre-tokens of the corpus are found by a pre-aggregated
shuffle and their pieces counted once. Per-document frequencies then join the counts: the ``hot``
most widespread pre-tokens, a fixed number, through a broadcast; all others by a shuffled join.

Defined results: a null text counts as empty (0 bytes, 0 tokens); texts whose pre-tokens cannot
be counted apart (special strings, a space before more white space) are counted whole by the
library; repeated rows each get a row; an empty table gives no row; further columns are ignored.
"""

from __future__ import annotations

from collections import Counter
from collections.abc import Iterator
from functools import partial
from itertools import chain

import pyarrow as pa
from pyspark.sql import DataFrame
from pyspark.sql import functions as F

from . import common
from .tokens import encoder, public_path

#: Pre-tokens that are broadcast with their counts; about 30 bytes each.
HOT = 150_000
#: Distinct pre-tokens a task holds before it passes their frequencies on.
HELD = 300_000
#: Start the pre-token at the beginning of a text, and stand for a document's own row; no other
#: pre-token holds a space.
HEAD, DOC = " ^", " #"


def _parts(text: str) -> list[str]:
    p = text.split(" ")
    p[0] = HEAD + p[0]
    return p


def _distinct(batches: Iterator[pa.RecordBatch], path: str) -> Iterator[pa.RecordBatch]:
    enc, seen = encoder(path, True, 4), Counter()

    def out():
        b = pa.RecordBatch.from_arrays([pa.array(list(seen), pa.string()), pa.array(list(seen.values()), pa.int64())], ["piece", "df"])
        seen.clear()
        return b

    for b in common.slices(batches, "text"):
        seen.update(chain.from_iterable(set(_parts(t)) for t in b.column(0).to_pylist() if enc.plain(t)))
        if len(seen) > HELD:
            yield out()
    yield out()


def _count(batches: Iterator[pa.RecordBatch], path: str) -> Iterator[pa.RecordBatch]:
    enc = encoder(path, True, 4)
    for b in batches:
        n = [len(enc.head(p[len(HEAD) :]) if p.startswith(HEAD) else enc.segment(p)) // 4 for p in b.column(0).to_pylist()]
        enc.memo.clear()  # each comes once
        yield pa.RecordBatch.from_arrays([b.column(0), b.column(1), pa.array(n, pa.int64())], ["piece", "df", "n"])


def _frequencies(batches: Iterator[pa.RecordBatch], path: str, hot) -> Iterator[pa.RecordBatch]:
    """Per document: its own row, with what the broadcast settles, and a row for each other pre-token."""
    enc, counts = encoder(path, True, 4), hot.value
    get = counts.get
    for b in common.slices(batches, "text"):
        uids: list = []
        docs: list = []
        sizes: list = []
        pieces: list = []
        freqs: list = []
        for text, uid, doc, size in zip(*(b.column(i).to_pylist() for i in range(4))):
            plain, total, cold = enc.plain(text), 0, []
            if plain:
                for p in _parts(text):
                    n = get(p)
                    if n is None:
                        cold.append(p)
                    else:
                        total += n
            else:
                total = len(enc.whole(text)) // 4
            c = Counter(cold)
            uids += [uid] * (len(c) + 1)
            docs += [doc, *[None] * len(c)]
            sizes += [size, *[None] * len(c)]
            pieces.append(f"{DOC}{uid % 4096}")
            pieces += c.keys()
            freqs.append(total)
            freqs += c.values()
        yield pa.RecordBatch.from_arrays([pa.array(uids, pa.int64()), pa.array(docs, pa.int64()), pa.array(sizes, pa.int64()), pa.array(pieces, pa.string()), pa.array(freqs, pa.int64())], ["uid", "doc_id", "n_bytes", "piece", "freq"])


def vocabulary(docs: DataFrame, tokenizer: str) -> DataFrame:
    """Each distinct pre-token once: piece, df (texts that hold it), n (token count)."""
    texts = docs.select(F.coalesce("text", F.lit("")).alias("text"))
    df = common.arrow_map(texts, partial(_distinct, path=tokenizer), "piece string, df long").groupBy("piece").agg(F.sum("df").alias("df"))
    return common.materialize(common.arrow_map(df, partial(_count, path=tokenizer), "piece string, df long, n long"), "pieces")


def count_tokens(docs: DataFrame, tokenizer: str | None = None, limit: int = 1024, hot: int = HOT) -> DataFrame:
    """doc_id, n_bytes, n_tokens, over_limit for each row of ``docs(doc_id, text)``."""
    spark, tokenizer = docs.sparkSession, tokenizer or public_path("byte_bpe_50k.json")
    pieces = vocabulary(docs, tokenizer)
    top = pieces.orderBy(F.desc("df"), "piece").limit(hot).select("piece", "n").toArrow()  # at most ``hot`` rows
    settled = spark.sparkContext.broadcast(dict(zip(top.column(0).to_pylist(), top.column(1).to_pylist())))
    text = F.coalesce("text", F.lit(""))
    rows = docs.select(text.alias("text"), F.monotonically_increasing_id().alias("uid"), F.col("doc_id").cast("long").alias("doc_id"), F.octet_length(text).cast("long").alias("n_bytes"))
    freq = common.arrow_map(rows, partial(_frequencies, path=tokenizer, hot=settled), "uid long, doc_id long, n_bytes long, piece string, freq long")
    counted = freq.join(pieces.select("piece", "n"), "piece", "left").withColumn("n", F.col("freq") * F.coalesce("n", F.lit(1)))
    totals = counted.groupBy("uid").agg(F.max("doc_id").alias("doc_id"), F.max("n_bytes").alias("n_bytes"), F.sum("n").alias("n_tokens"))
    return totals.select("doc_id", "n_bytes", "n_tokens", (F.col("n_tokens") > limit).alias("over_limit"))


def query(spark, sf_dir: str) -> DataFrame:
    return count_tokens(common.table(spark, sf_dir, "documents"))
