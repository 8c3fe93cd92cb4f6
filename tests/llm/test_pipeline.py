"""The pipeline stage by stage against plain Python, and over edge rows."""

import zlib

import numpy as np
import pytest
from pyspark.sql import functions as F
from tokenizers import Tokenizer

import corpus_pipeline as P
from domrank.llm import common, pii, quality, simhash, tokens

from .test_operators import plain_contamination
from .test_overlap import plain_first

SF = "/root/testdata/sf0.001"


def rows(df):
    return sorted((r.doc_id, r.text) for r in df.collect())


def test_stages_equal_plain_python(spark):
    docs = common.table(spark, SF, "documents")
    forest = quality.fit(docs, common.table(spark, SF, "labels"))
    source = rows(docs)
    x = np.array([quality.statistics(t) for _, t in source])
    kept = [r for r, s in zip(source, forest.probability(x)) if s >= 0.3]
    one = common.materialize(P.quality_stage(spark, docs, SF), "one")
    assert rows(one) == kept and one.columns == docs.columns
    kept = plain_first(kept)
    two = common.materialize(P.near_duplicate_stage(spark, one, SF), "two")
    assert rows(two) == kept
    items = [(r.item_id, r.text) for r in common.table(spark, SF, "benchmark").collect()]
    bad = {d for d, *_, c in plain_contamination(kept, items) if c}
    kept = [r for r in kept if str(r[0]) not in bad]
    three = common.materialize(P.decontamination_stage(spark, two, SF), "three")
    assert rows(three) == kept
    kept = [(d, pii.redact(t, s)) for (d, t), (_, s) in zip(kept, pii.detect([t for _, t in kept], pii.trained()))]
    four = common.materialize(P.personal_data_stage(spark, three, SF), "four")
    assert rows(four) == kept and all(r.n_chars == len(r.text) for r in four.collect())
    tok = Tokenizer.from_file(tokens.public_path("word_bpe_49k.json"))
    got = {}
    for r in P.packing_stage(spark, four, SF).collect():
        got.setdefault(r.doc_id, []).append(r)
    assert set(got) == {d for d, _ in kept}
    for d, t in kept:
        ids, at = np.array(tok.encode(t, add_special_tokens=False).ids + [1], "<u4"), 0
        for r in sorted(got[d], key=lambda r: r.start):
            assert r.start == at and r.ids_crc32 == zlib.crc32(ids[at : at + r.length].tobytes())
            at += r.length
        assert at == len(ids)


def test_edge_rows_pass_every_stage(spark, tmp_path):
    t = "One plain sentence of ordinary words that stays. " * 5
    data = [(1, t, "en", "s", 9), (1, t, "en", "s", 9), (None, t, "en", "s", 9), (2, None, None, None, None), (3, "", "en", "s", 0)]
    df = spark.createDataFrame(data, "doc_id long, text string, lang string, source string, n_chars long").withColumn("_row", F.lit("x"))
    for docs in (df, df.limit(0)):
        at = docs
        for name, stage in P.STAGES:
            at = common.materialize(stage(spark, at, SF), name)
            if name != "packing":
                assert at.columns == df.columns
            if name == "near_duplicates" and docs is df:
                assert at.where(F.col("text").contains("plain")).count() <= 1


def test_rows_are_dropped_whatever_the_splits_of_a_read(spark, tmp_path, monkeypatch):
    """Jobs of one stage that split the files otherwise still mean the same rows."""
    path = str(tmp_path / "docs")
    common.table(spark, SF, "documents").repartition(9).write.parquet(path)
    docs, plain, write, calls = spark.read.parquet(path), rows(common.table(spark, SF, "documents")), common.materialize, []

    def resplit(df, what, small=False):
        calls.append(what)
        spark.conf.set("spark.sql.files.maxPartitionBytes", "1k" if len(calls) % 2 else "128m")
        return write(df, what, small)

    monkeypatch.setattr(common, "materialize", resplit)
    try:
        assert rows(P.near_duplicate_stage(spark, docs, SF)) == plain_first(plain)
    finally:
        spark.conf.unset("spark.sql.files.maxPartitionBytes")
    assert len(calls) > 4


def test_run(spark):
    assert [n for n, _ in P.STAGES] == ["quality", "near_duplicates", "decontamination", "personal_data", "packing"]
    assert P.run(spark, SF).count() > 0
    assert simhash.RADIUS == 4
    assert pytest.approx(quality.THRESHOLD) == 0.3
