"""Benchmark decontamination by a distributed positional inverted index, in DataFrame operations only.

``build_index`` stores token postings of the training texts: for every word that the benchmark
uses, the document and the position. ``phrase_matches`` answers each benchmark window from its
rarest terms: the offset-adjusted posting lists of the two rarest terms are intersected, which
leaves few (document, item, shift) diagonals, and the postings of all terms on those diagonals are
then intersected to find exact runs. ``proximity_matches`` lets the two rarest terms be displaced.

Defined results: a null text has no words; an empty benchmark hits nothing; repeated benchmark
rows and rows of equal ``item_id`` count once in ``n_items``; a null ``item_id`` can hit words but
is not listed; repeated documents each get a row; further columns are ignored.
"""

from __future__ import annotations

import string

from pyspark.sql import Column, DataFrame, Window
from pyspark.sql import functions as F

from . import common

#: Characters between words, after lower-casing A-Z.
BETWEEN = r"[\x00-\x2F\x3A-\x60\x7B-\x7F]+"
#: Rows up to which a relation derived from the benchmark, or from what it hit, is broadcast.
BROADCAST_ROWS = 1_000_000
#: Stands for a document's own row in the index; no word is empty.
LENGTH = ""


def words(text: Column) -> Column:
    """Words of a text; ASCII text takes the fast lower-casing."""
    lowered = F.when(F.octet_length(text) == F.char_length(text), F.lower(text)).otherwise(F.translate(text, string.ascii_uppercase, string.ascii_lowercase))
    return F.filter(F.split(lowered, BETWEEN), lambda w: w != "")


def _bounded(df: DataFrame, rows: int) -> DataFrame:
    """Broadcast a relation whose counted rows are few; otherwise leave the choice to the optimizer."""
    return F.broadcast(df) if rows <= BROADCAST_ROWS else df


class Benchmark:
    """The test side: item words with term numbers, and their count."""

    def __init__(self, items: DataFrame, width: int = 13):
        raw = items.select(F.col("item_id").cast("string").alias("item_id"), words(F.col("text")).alias("w")).where(F.size("w") > 0).distinct()
        raw = common.materialize(raw.withColumn("item", F.monotonically_increasing_id()), "decontam-items")
        w = raw.select("item", "item_id", F.size("w").alias("n"), F.posexplode("w").alias("ipos", "word"))
        vocabulary = w.select("word").distinct()
        numbered = vocabulary.withColumn("term", F.monotonically_increasing_id().cast("long"))
        self.vocabulary = common.materialize(numbered, "decontam-terms")
        self.words = common.materialize(w.join(self.vocabulary, "word").select("item", "item_id", "n", "ipos", "term"), "decontam-words")
        self.rows = self.words.count()
        self.width = width

    def anchors(self, index: DataFrame) -> DataFrame:
        """The two rarest terms of every window: item, pos1, term1, pos2, term2 (null for one word)."""
        used = _bounded(self.words.select("term").distinct(), self.rows)
        df = index.join(used, "term", "left_semi").groupBy("term").agg(F.count("*").alias("df"))
        w = self.words.join(df, "term")  # a term that no document holds ends its windows
        span = F.least(F.lit(self.width), "n")
        starts = F.sequence(F.greatest(F.lit(0), F.col("ipos") - span + 1), F.least(F.col("ipos"), F.col("n") - span))
        per = w.select("item", span.alias("span"), F.explode(starts).alias("start"), F.struct("df", "ipos", "term").alias("t"))
        lists = per.groupBy("item", "span", "start").agg(F.array_sort(F.collect_list("t")).alias("t")).where(F.size("t") == F.col("span"))
        first, second = F.col("t")[0], F.get("t", F.lit(1))
        return lists.select("item", first.ipos.alias("pos1"), first.term.alias("term1"), second.ipos.alias("pos2"), second.term.alias("term2")).distinct()


def build_index(docs: DataFrame, bench: Benchmark) -> DataFrame:
    """Stored postings (uid, doc_id, term, pos) of ``docs(doc_id, text)`` over the benchmark's words,
    and for each document a row with term -1 whose position is its number of words."""
    terms = bench.vocabulary.unionByName(docs.sparkSession.createDataFrame([(LENGTH, -1)], "word string, term long"))
    # A posting per word of the text would carry the identifier each time; it stays on the length row.
    rows = docs.select(F.monotonically_increasing_id().alias("uid"), F.col("doc_id").cast("long").alias("doc_id"), F.concat(F.coalesce(words(F.col("text")), F.array().cast("array<string>")), F.array(F.lit(LENGTH))).alias("w"))
    postings = rows.select("uid", "doc_id", F.posexplode("w").alias("pos", "word")).join(_bounded(terms, bench.rows), "word")
    return common.materialize(postings.select("uid", F.when(F.col("term") < 0, F.col("doc_id")).alias("doc_id"), "term", "pos"), "decontam-index")


def phrase_matches(index: DataFrame, bench: Benchmark) -> DataFrame:
    """Maximal exact runs: uid, item, item_id, start, end (word positions, end exclusive)."""
    anchors = common.materialize(bench.anchors(index), "decontam-anchors")
    few = _bounded(anchors, anchors.count())
    first = index.join(few, index.term == few.term1).select("uid", "item", (F.col("pos") - F.col("pos1")).alias("shift"), "pos2", "term2")
    lists2 = index.join(_bounded(anchors.select(F.col("term2").alias("term")).distinct(), bench.rows), "term", "left_semi")
    second = lists2.select(F.col("uid").alias("uid2"), F.col("term").alias("term_b"), F.col("pos").alias("pos_b"))
    both = first.where("term2 is not null").join(second, (F.col("uid") == F.col("uid2")) & (F.col("term2") == F.col("term_b")) & (F.col("shift") + F.col("pos2") == F.col("pos_b")), "left_semi")
    diagonals = both.select("uid", "item", "shift").union(first.where("term2 is null").select("uid", "item", "shift")).distinct()
    diagonals = common.materialize(diagonals, "decontam-diagonals")
    n = diagonals.count()
    wanted = diagonals.join(_bounded(bench.words, bench.rows), "item").select("uid", "item", "item_id", "n", "shift", "ipos", "term", (F.col("shift") + F.col("ipos")).alias("pos"))
    near = index.where("term >= 0").join(_bounded(diagonals.select("uid").distinct(), n), "uid", "left_semi").select("uid", "term", "pos")
    matched = wanted.join(near, ["uid", "term", "pos"]).select("uid", "item", "item_id", "n", "shift", "ipos")
    line = Window.partitionBy("uid", "item", "shift").orderBy("ipos")
    runs = matched.withColumn("run", F.col("ipos") - F.row_number().over(line)).groupBy("uid", "item", "item_id", "n", "shift", "run").agg(F.min("ipos").alias("a"), F.max("ipos").alias("b"))
    exact = runs.where(F.col("b") - F.col("a") + 1 >= F.least(F.lit(bench.width), "n"))
    return exact.select("uid", "item", "item_id", (F.col("shift") + F.col("a")).alias("start"), (F.col("shift") + F.col("b") + 1).alias("end"))


def proximity_matches(index: DataFrame, bench: Benchmark, slop: int = 3) -> DataFrame:
    """Documents where a window's two rarest terms stand at their distance, give or take ``slop``
    words: uid, item, pos (of the rarest), displacement."""
    anchors = common.materialize(bench.anchors(index).where("term2 is not null"), "decontam-anchors")
    few = _bounded(anchors, anchors.count())
    first = index.join(few, index.term == few.term1).select("uid", "item", "pos", "pos1", "pos2", "term2", F.explode(F.sequence(F.lit(-slop), F.lit(slop))).alias("displacement"))
    first = first.withColumn("at", F.col("pos") + F.col("pos2") - F.col("pos1") + F.col("displacement"))
    second = index.select("uid", F.col("term").alias("term2"), F.col("pos").alias("at"))
    return first.join(second, ["uid", "term2", "at"]).select("uid", "item", "pos", "displacement").distinct()


def contamination(docs: DataFrame, items: DataFrame, width: int = 13) -> DataFrame:
    """doc_id, n_words, n_hit, n_items, items_sha256, contaminated for each row of ``docs``."""
    bench = Benchmark(items, width)
    index = build_index(docs, bench)
    runs = common.materialize(phrase_matches(index, bench), "decontam-runs")
    order = Window.partitionBy("uid").orderBy("start", "end")
    before = F.coalesce(F.max("end").over(order.rowsBetween(Window.unboundedPreceding, -1)), F.lit(0))
    covered = runs.select("uid", "start", "end").distinct().withColumn("fresh", F.greatest(F.lit(0), F.col("end") - F.greatest("start", before)))
    hits = covered.groupBy("uid").agg(F.sum("fresh").alias("n_hit"))
    names = runs.groupBy("uid").agg(F.sort_array(F.collect_set("item_id")).alias("ids"))
    heads = index.where("term = -1").select("uid", "doc_id", F.col("pos").cast("long").alias("n_words"))
    n_hit, ids = F.coalesce("n_hit", F.lit(0)), F.coalesce("ids", F.array().cast("array<string>"))
    found = hits.join(names, "uid")
    return heads.join(found, "uid", "left").select(
        "doc_id",
        "n_words",
        n_hit.cast("long").alias("n_hit"),
        F.size(ids).cast("long").alias("n_items"),
        F.sha2(F.concat_ws(",", ids), 256).alias("items_sha256"),
        ((n_hit > 0) & (20 * n_hit >= F.col("n_words"))).alias("contaminated"),
    )


def query(spark, sf_dir: str) -> DataFrame:
    return contamination(common.table(spark, sf_dir, "documents"), common.table(spark, sf_dir, "benchmark"))


_SQL_WORDS = f"""list_filter(regexp_split_to_array(translate(coalesce(text, ''), '{string.ascii_uppercase}', '{string.ascii_lowercase}'),
    '[\\x00-\\x2F\\x3A-\\x60\\x7B-\\x7F]+'), lambda w: w <> '')"""

ORACLE = f"""
WITH d AS (SELECT doc_id, {_SQL_WORDS} AS w FROM documents),
i AS (SELECT CAST(item_id AS VARCHAR) AS item_id, {_SQL_WORDS} AS w FROM benchmark),
iw AS (
  SELECT DISTINCT item_id, least(13, len(w)) AS span, array_to_string(w[s + 1 : s + least(13, len(w))], ' ') AS gram
  FROM (SELECT item_id, w, unnest(range(0, len(w) - least(13, len(w)) + 1)) AS s FROM i WHERE len(w) > 0)),
dw AS (
  SELECT doc_id, span, s, array_to_string(w[s + 1 : s + span], ' ') AS gram
  FROM (SELECT doc_id, w, span, unnest(range(0, len(w) - span + 1)) AS s
        FROM d, (SELECT DISTINCT span FROM iw) WHERE len(w) >= span)),
m AS (SELECT doc_id, item_id, s, dw.span AS span FROM dw JOIN iw ON dw.span = iw.span AND dw.gram = iw.gram),
h AS (SELECT doc_id, count(DISTINCT p) AS n_hit FROM (SELECT doc_id, unnest(range(s, s + span)) AS p FROM m) GROUP BY doc_id),
n AS (SELECT doc_id, count(*) AS n_items, string_agg(item_id, ',' ORDER BY item_id) AS ids FROM (SELECT DISTINCT doc_id, item_id FROM m) GROUP BY doc_id)
SELECT d.doc_id, CAST(len(w) AS BIGINT) AS n_words, CAST(coalesce(n_hit, 0) AS BIGINT) AS n_hit, CAST(coalesce(n_items, 0) AS BIGINT) AS n_items,
  sha256(coalesce(ids, '')) AS items_sha256, coalesce(n_hit, 0) > 0 AND 20 * coalesce(n_hit, 0) >= len(w) AS contaminated
FROM d LEFT JOIN h ON d.doc_id = h.doc_id LEFT JOIN n ON d.doc_id = n.doc_id
"""
