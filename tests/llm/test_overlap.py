"""Near-duplicates of the pipeline against every pair's exact five-word similarity."""

import random
from collections import Counter

import numpy as np

import corpus_pipeline as P
from domrank.llm import common, overlap, simhash


def plain_first(rows):
    """Rows (doc_id, text) of smallest identifier of each class, by plain Python."""
    sets, holders, root = [], {}, list(range(len(rows)))

    def find(x):
        while root[x] != x:
            x = root[x]
        return x

    for _, t in rows:
        w = (t or "").lower().split()
        sets.append({tuple(w[i : i + 5]) for i in range(max(1, len(w) - 4))} if w else set())
    empty = next((i for i, s in enumerate(sets) if not s), None)
    for i, s in enumerate(sets):
        shared = Counter(j for x in s for j in holders.setdefault(x, []))
        hits = [j for j, n in shared.items() if 5 * n >= 4 * (len(s) + len(sets[j]) - n)]
        for j in hits if s else [empty]:
            a, b = find(i), find(j)
            root[max(a, b)] = min(a, b)
        for x in s:
            holders[x].append(i)
    return [r for i, r in enumerate(rows) if find(i) == i]


def rows(df):
    return sorted((r.doc_id, r.text) for r in df.collect())


def test_stage_equals_every_pair(spark):
    for sf in ("sf0.001", "sf0.01"):
        docs = common.table(spark, f"/root/testdata/{sf}", "documents")
        got = P.near_duplicate_stage(spark, docs, "")
        assert rows(got) == plain_first(rows(docs)) and got.columns == docs.columns


def test_pair_beyond_four_bits_is_one_document(spark):
    docs = common.table(spark, "/root/testdata/sf0.001", "documents").where("doc_id in (1, 177)")
    assert [d for d, _ in rows(P.near_duplicate_stage(spark, docs, ""))] == [1]


def test_sets_meet_by_segment_popcounts(spark, monkeypatch):
    """The stage asks the segment-popcount grid, and near texts that meet only there are one document."""
    rng = random.Random(3)
    base = [f"w{rng.randrange(10**6)}" for _ in range(2000)]
    data = [(0, " ".join(base)), (1, " ".join(f"c{i}" if i % 500 == 100 else w for i, w in enumerate(base))), (2, "another text of its own")]
    data.append((3, "".join(f"{t} " for t in base[:1400])))  # Jaccard 0.7: not one
    a, b = (simhash.majority(np.unique(simhash.shingles(data[i][1], 5))) for i in (0, 1))
    assert 0 < ((a ^ b) % (1 << 64)).bit_count() <= simhash.RADIUS
    asked, grid = [], simhash.links
    monkeypatch.setattr(simhash, "links", lambda fps, *how: asked.append(fps.columns) or grid(fps, *how))
    # Bands that no two sets share; this process's ``near_duplicates`` builds the meetings.
    lone = overlap.F.explode(overlap.F.array(overlap.F.xxhash64("fp")))
    monkeypatch.setattr(overlap.F, "explode", lambda c, explode=overlap.F.explode: lone if isinstance(c, str) else explode(c))
    docs = spark.createDataFrame(data, "doc_id long, text string")
    assert [d for d, _ in rows(P.near_duplicate_stage(spark, docs, ""))] == [0, 2, 3] and asked == [["fp"]]


def test_members_that_only_meet_each_other(spark):
    """Chains and groups whose members are not near the smallest of their band."""
    rng = random.Random(7)
    word = lambda: f"w{rng.randrange(10**6)}"
    data = []
    for _ in range(30):
        base = [word() for _ in range(60)]
        for _ in range(6):
            base = base[:]
            for _ in range(rng.randrange(1, 3)):
                base[rng.randrange(60)] = word()
            data.append((len(data), " ".join(base)))
            data.append((len(data), " ".join(base[: 60 - rng.randrange(12)])))
    docs = spark.createDataFrame([*data, (len(data), ""), (len(data) + 1, "  ")], "doc_id long, text string")
    assert rows(P.near_duplicate_stage(spark, docs, "")) == plain_first(rows(docs))
    assert overlap.SHINGLE == 5 and overlap.LEAST == (4, 5)
