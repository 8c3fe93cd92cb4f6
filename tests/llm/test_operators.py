"""Training-data operators against brute force, round trips and held-out accuracy, with edge rows."""

import hashlib
import random
import re
import zlib
from collections import Counter

import numpy as np
import pytest
from pyspark.sql import functions as F
from tokenizers import Tokenizer

from domrank.llm import ann, chat, common, decontam, gbdt, packing, pii, quality, simhash, sstable, tokencount, tokens, toxicity

SF = "/root/testdata/sf0.001"
DOC = "doc_id long, text string, lang string, source string, n_chars long"
RNG = random.Random(4)
LONG = " ".join(RNG.choice(("alpha", "béta", "gamma.", "x1", "Δ")) for _ in range(30_000))
EDGE = [None, "", " ", "  two  spaces \n\n tail ", "a <|endoftext|> b", "Ünï ñ ÀÉ ß", "漢字 and\ttabs\r\n", "don't stop", LONG, "same text here", "same text here", "x"]


@pytest.fixture(scope="module")
def edge(spark):
    rows = [(i if i != 5 else None, t, None, "s", 1) for i, t in enumerate(EDGE)]
    return spark.createDataFrame([*rows, rows[9]], DOC).withColumn("text_", F.lit(1)).withColumn("h", F.lit("clash")).withColumn("score", F.lit(2)).withColumn("uid", F.lit(3))


@pytest.fixture(scope="module")
def empty(spark):
    return spark.createDataFrame([], DOC)


def tok(name):
    return Tokenizer.from_file(tokens.public_path(name))


@pytest.mark.parametrize("name,keeps,width", [("byte_bpe_50k.json", True, 4), ("word_bpe_49k.json", False, 2)])
def test_segment_encoder_equals_library(name, keeps, width):
    enc = tokens.SegmentEncoder(tokens.public_path(name), keeps, width, memo=50)
    parts = [" ", "  ", "\n", "a", "B", "'s", "É", "<|endoftext|>", "12", ".", "-", "Ω", "\t", "the", " of", "\x1c", "漢", "Words", "foo,", "...", "²", "\r\n", "ß", "́"]
    texts = ["".join(RNG.choice(parts) for _ in range(RNG.randint(0, 30))) for _ in range(3000)] + [t or "" for t in EDGE]
    for at in range(0, len(texts), 100):
        for t, got in zip(texts[at : at + 100], enc.encode_batch(texts[at : at + 100])):
            assert got == enc.whole(t), t


def test_token_counts(spark, edge, empty):
    t = tok("byte_bpe_50k.json")
    want = sorted((len((r.text or "").encode()), len(t.encode(r.text or "", add_special_tokens=False).ids), str(r.doc_id)) for r in edge.collect())
    for hot in (0, 3, 1000):
        got = tokencount.count_tokens(edge, hot=hot).collect()
        assert sorted((r.n_bytes, r.n_tokens, str(r.doc_id)) for r in got) == want
        assert all(r.over_limit == (r.n_tokens > 1024) for r in got)
    assert tokencount.count_tokens(empty).count() == 0


def test_sorted_shards_round_trip(spark, edge, empty, monkeypatch):
    t = tok("byte_bpe_50k.json")
    manifest = sstable.write_shards(edge)
    got = sstable.read_shards(manifest).orderBy("start").collect()
    ids = {}
    for r in edge.collect():
        ids.setdefault(r.doc_id, []).append(t.encode(r.text or "", add_special_tokens=False).ids + [2])
    assert [r.doc_id for r in got] == sorted((r.doc_id for r in got), key=lambda d: (d is not None, d or 0)) and len(got) == len(EDGE) + 1
    at = 0
    for r in got:
        crcs = {zlib.crc32(np.array(x, "<u4").tobytes()): len(x) for x in ids[r.doc_id]}
        assert r.start == at and crcs[r.ids_crc32] == r.n_tokens
        at += r.n_tokens
    assert [x.tolist() for x in sstable.lookup(manifest, 7)] == ids[7]
    assert sorted(x.tolist() for x in sstable.lookup(manifest, None)) == sorted(ids[None])
    assert sstable.lookup(manifest, 12345) == []
    assert sstable.read_shards(sstable.write_shards(empty)).count() == 0


def test_shard_format():
    w = sstable.ShardWriter(2)
    docs = {d: np.arange(d % 50, dtype="<u2") for d in range(-300, 6000, 7)}
    for d, v in sorted(docs.items()):
        w.add(sstable.key_of(d), v.tobytes())
    buf = bytes(w.finish())
    r = sstable.ShardReader(buf)
    assert len(r.blocks) > 1 and [sstable.doc_of(k) for k, _ in r] == sorted(docs)
    for d in (-300, 5993, 2003):
        assert (r.lookup(d)[0] == docs[d]).all()
    assert r.lookup(2) == [] and sum(r.may_hold(d) for d in range(100_000, 101_000)) < 40
    broken = bytearray(buf)
    broken[20] ^= 255
    with pytest.raises(ValueError):
        list(sstable.ShardReader(bytes(broken)))
    with pytest.raises(ValueError):
        sstable.ShardReader(buf[:-1])


def test_packing(spark, edge, empty):
    t = tok("word_bpe_49k.json")
    ids = {}
    for r in edge.collect():
        ids.setdefault(r.doc_id, []).append(t.encode(r.text or "", add_special_tokens=False).ids + [1])
    got = packing.pack(edge).collect()
    assert sum(r.length for r in got) == sum(len(x) for v in ids.values() for x in v)
    by = {}
    for r in got:
        by.setdefault(r.sequence_id, []).append(r)
        assert any(zlib.crc32(np.array(x[r.start : r.start + r.length], "<u4").tobytes()) == r.ids_crc32 and len(x) == r.doc_tokens for x in ids[r.doc_id])
    for pieces in by.values():
        at = 0
        for p in sorted(pieces, key=lambda p: p.offset):
            assert p.offset == at
            at += p.length
        assert at & (at - 1) == 0 and at <= 2048  # full, or a power of two
    assert packing.pack(empty).count() == 0
    grid = np.stack(np.meshgrid(*[np.arange(8)] * 3, indexing="ij"), -1).reshape(-1, 3)
    order = grid[np.argsort(packing.hilbert_key(grid, 3))]
    assert len(np.unique(packing.hilbert_key(grid, 3))) == 512 and (np.abs(np.diff(order, axis=0)).sum(1) == 1).all()


def plain_fingerprint(text):
    import xxhash

    w = re.findall(r"[^\x20\x09-\x0D]+", "".join(chr(ord(c) + 32) if "A" <= c <= "Z" else c for c in text or ""))
    if not w:
        return 0
    h = [xxhash.xxh64(" ".join(w[i : i + 4]).encode(), seed=42).intdigest() for i in range(max(1, len(w) - 3))]
    return sum(1 << b for b in range(64) if 2 * sum(x >> b & 1 for x in h) > len(h))


def components(fps, radius=4):
    root = list(range(len(fps)))

    def find(x):
        while root[x] != x:
            x = root[x]
        return x

    for i in range(len(fps)):
        for j in range(i):
            if (fps[i] ^ fps[j]).bit_count() <= radius:
                a, b = find(i), find(j)
                root[max(a, b)] = min(a, b)
    return [find(i) for i in range(len(fps))]


def test_simhash(spark, edge, empty):
    base = "one two three four five six seven eight nine ten " * 8
    rows = [(i, base + (f"tail{i}" if i % 3 else ""), None, None, None) for i in range(30)]
    docs = edge.select("doc_id", "text").union(spark.createDataFrame(rows, DOC).select(F.col("doc_id") + 100, "text"))
    src = docs.collect()
    fps = [plain_fingerprint(r.text) for r in src]
    comp = components(fps)
    low = {}
    for c, r in zip(comp, src):
        if r.doc_id is not None:
            low[c] = min(low.get(c, r.doc_id), r.doc_id)
    want = sorted((str(r.doc_id), format(f, "016x"), str(low.get(c))) for r, f, c in zip(src, fps, comp))
    got = simhash.near_duplicates(docs).collect()
    assert sorted((str(r.doc_id), r.fingerprint, str(r.component_id)) for r in got) == want
    assert simhash.near_duplicates(empty).count() == 0


@pytest.mark.parametrize("chunk,blocks", [(1 << 16, None), (3, 7)])
def test_simhash_chains_and_split_cells(spark, chunk, blocks):
    rng = np.random.default_rng(0)
    fps = set()
    for x in rng.integers(0, 2**63, 12):
        cur = int(x)
        for _ in range(20):
            for b in rng.choice(63, 3, replace=False):
                cur ^= 1 << int(b)
            fps.add(cur)
    fps = sorted(fps)
    df = spark.createDataFrame([(f,) for f in fps], "fp long")
    classes = {r.fp: r.root for r in simhash.classes(simhash.links(df, 4, chunk, blocks)).collect()}
    roots = [classes.get(f, f) for f in fps]
    comp = components(fps)
    assert len(set(roots)) == len(set(comp)) == len(set(zip(roots, comp)))


def test_popcount_bound():
    a, b = (np.random.default_rng(i).integers(0, 2**63, 500).astype(np.uint64) for i in (1, 2))
    ea, eb = simhash.embed(a), simhash.embed(b)
    assert (simhash.manhattan(ea, eb) <= np.bitwise_count(a ^ b)).all()
    assert all(len(simhash.masks(n)) for n in (6, 7, 12))


def plain_words(t):
    return re.findall(r"[^\x00-\x2F\x3A-\x60\x7B-\x7F]+", "".join(chr(ord(c) + 32) if "A" <= c <= "Z" else c for c in t or ""))


def plain_contamination(docs, items):
    grams = {}
    for item, t in items:
        w = plain_words(t)
        n = min(13, len(w))
        for i in range(len(w) - n + 1 if n else 0):
            grams.setdefault((n, tuple(w[i : i + n])), set()).add(item)
    out = []
    for doc, t in docs:
        w, hit, found = plain_words(t), set(), set()
        for (n, g), names in grams.items():
            for i in range(len(w) - n + 1):
                if tuple(w[i : i + n]) == g:
                    hit |= set(range(i, i + n))
                    found |= {x for x in names if x is not None}
        ids = ",".join(sorted(map(str, found)))
        out.append((str(doc), len(w), len(hit), len(found), hashlib.sha256(ids.encode()).hexdigest(), bool(hit) and 20 * len(hit) >= len(w)))
    return sorted(out)


def test_decontamination(spark, edge, empty):
    words = [f"w{i}" for i in range(30)]
    rng = random.Random(1)
    items = [(1, " ".join(words[:20])), (2, "Alpha beta, GAMMA"), (3, " ".join(words[10:30])), (4, None), (5, "..."), (6, " ".join(["the"] * 15)), (2, "Alpha beta, GAMMA"), (None, "x1 y1"), (7, "Ünï ñ")]
    texts = [" ".join(rng.choice(words[:4] + ["the", "zz"]) for _ in range(60)) for _ in range(5)]
    texts += ["pre " + " ".join(words[3:18]) + " post", " ".join(words), "x alpha BETA gamma alpha beta gamma", "the " * 40, " ".join(words[:12]), "x1 y1 x1 y1", "Ünï ñ"]
    docs = edge.select("doc_id", "text").union(spark.createDataFrame(list(enumerate(texts, 50)), "doc_id long, text string"))
    bench = spark.createDataFrame(items, "item_id long, text string")
    got = decontam.contamination(docs, bench).collect()
    want = plain_contamination([(r.doc_id, r.text) for r in docs.collect()], items)
    assert sorted((str(r.doc_id), r.n_words, r.n_hit, r.n_items, r.items_sha256, r.contaminated) for r in got) == want
    assert decontam.contamination(empty, bench).count() == 0
    assert not any(r.n_hit for r in decontam.contamination(docs, bench.limit(0)).collect())
    b = decontam.Benchmark(bench.where("item_id = 1"))
    index = decontam.build_index(spark.createDataFrame([(0, "w0 x " + " ".join(words[1:20]))], "doc_id long, text string"), b)
    assert decontam.phrase_matches(index, b).count() == 1
    near = {r.displacement for r in decontam.proximity_matches(index, b, 2).collect()}
    assert 0 in near and near <= {-1, 0, 1}


BASE = {"email": r"[A-Za-z0-9._%+-]+@[A-Za-z0-9-]+(\.[A-Za-z0-9-]+)+", "ip": r"[0-9]+(\.[0-9]+)(\.[0-9]+)(\.[0-9]+)", "card": r"[0-9]([\x20-]?[0-9])+", "phone": r"\+[0-9][\x20().0-9-]+[0-9]"}


def plain_spans(t):
    out = []
    for no, (kind, p) in enumerate(BASE.items()):
        for m in re.finditer(p, t):
            d = re.sub("[^0-9]", "", m.group())
            if kind == "ip" and any(int(x) > 255 for x in m.group().split(".")):
                continue
            if kind == "card" and not (14 <= len(d) <= 19 and pii.luhn(d)):
                continue
            if kind == "phone" and not 10 <= len(d) <= 15:
                continue
            out.append((m.start(), no, m.end()))
    return [(pii.KINDS[k], a, b) for a, k, b in sorted(out)]


def test_base_spans_equal_the_expressions():
    rng = random.Random(2)
    for _ in range(15_000):
        s = "".join(rng.choice("a@.1 2+-(0)9%_b\n٣") for _ in range(rng.randint(0, 60)))
        assert pii.base_spans(s) == plain_spans(s), s


def test_personal_data(spark, edge, empty):
    text = "é mail bo.b@x-y.org, ip 10.0.0.1 and 10.0.0.999; card 4111 1111 1111 1111 phone +1 (555) 010-9999, also (555) 123-4567 today 2024-01-02."
    docs = edge.unionByName(spark.createDataFrame([(70, text), (71, "no data")], "doc_id long, text string"), allowMissingColumns=True)  # with columns of clashing names
    got = {r.doc_id: r for r in pii.find(docs).collect()}
    for r in docs.collect():
        assert got[r.doc_id].base_sha256 == hashlib.sha256(pii.digest(plain_spans(r.text or "")).encode()).hexdigest()
    r = got[70]
    assert (r.n_email, r.n_ip, r.n_card, r.n_phone) == (1, 1, 1, 1)
    base = pii.digest(plain_spans(text)).split(",")
    assert [s for s in r.spans.split(",") if s in base] == base and r.n_added == len(r.spans.split(",")) - len(base)
    assert got[71].spans == "" and pii.find(empty).count() == 0
    clean = {x.doc_id: x.text for x in pii.redacted(docs).collect()}
    assert "[EMAIL]" in clean[70] and "4111" not in clean[70] and "2024-01-02" in clean[70] and clean[71] == "no data"


def test_tagger_learns_and_its_gradient(spark):
    x, y = pii.training_windows(12, 5)
    t = pii.Tagger(hidden=4)
    loss, grads = t.loss_and_gradient(x, y)
    for name, at in (("fx", (7, 3)), ("bh", (1, 2)), ("o", (2, 1)), ("t", (0, 1)), ("fc", (5,))):
        old, eps = t.p[name][at], 1e-5
        t.p[name][at] = old + eps
        up = t.loss_and_gradient(x, y)[0]
        t.p[name][at] = old - eps
        down = t.loss_and_gradient(x, y)[0]
        t.p[name][at] = old
        assert grads[name][at] == pytest.approx((up - down) / (2 * eps), rel=1e-3, abs=1e-6)
    texts = [r.text or "" for r in common.table(spark, "/root/testdata/sf0.01", "documents").collect()]
    found = pii.tagged_spans(texts, pii.trained())
    base = [set(pii.base_spans(t)) for t in texts]
    assert sum(len(b & set(f)) for b, f in zip(base, found)) >= 0.95 * sum(map(len, base)) > 20
    keys = [{(m.start(1), m.end(1)) for m in re.finditer(r'(?i)token = "([0-9a-f]{40})"', t)} for t in texts]
    added = [[(k, a, b) for k, a, b in pii.added_spans(t, list(b), f)] for t, b, f in zip(texts, base, found)]
    marked = [{(a, b) for k, a, b in m if k == "secret"} for m in added]
    assert sum(len(k & m) for k, m in zip(keys, marked)) >= 0.95 * sum(map(len, keys)) > 5
    assert sum(map(len, added)) <= 1.05 * sum(map(len, keys))  # clean text is left alone
    odd = ["call (555) 123-4567 or 555.123.4567 now", "api_key: sk-9fK2mQ8xZ1vB7nL4tR6yW3cD5 end", "card 4012.8888.8888.1881 ok"]
    got = [pii.detect([t], pii.trained())[0][1] for t in odd]
    assert "phone" in {k for k, _, _ in got[0]} and [odd[1][a:b] for _, a, b in got[1]] == ["sk-9fK2mQ8xZ1vB7nL4tR6yW3cD5"]
    xs, ys = pii.training_windows(200, 77)
    assert (pii.trained().decode(xs) == ys).mean() > 0.97


def test_windows_left_out_change_no_span(spark, monkeypatch):
    """Only windows a valid span can reach are decoded, with the spans of decoding all of them."""
    tagger, rng, read = pii.trained(), random.Random(9), []
    decode = type(tagger).decode
    monkeypatch.setattr(pii.Tagger, "decode", lambda self, x: read.append(len(x)) or decode(self, x))
    parts = ["some plain words, ", "token = ", "key: ", "a" * 90, "deadBEEF" * 9, "9f3b77c01d", "/", "@", "x.y@z-w.org ", "(555) 123-4567 ", "10.20.30.40", "4111.1111.1111.1111 ", "é", " ", "\n", "7"]
    texts = ["".join(rng.choice(parts) for _ in range(rng.randint(0, 120))) for _ in range(150)]
    texts += [" ".join(["words"] * n) + " token = '" + "abcdef" * m + "12'" for n in (1, 36, 40, 77) for m in (3, 30, 45, 90)]
    texts += [r.text or "" for r in common.table(spark, "/root/testdata/sf0.01", "documents").collect()]
    added = lambda ts, **how: [pii.added_spans(t, pii.base_spans(t), f) for t, f in zip(ts, pii.tagged_spans(ts, tagger, **how))]
    whole, all_read = added(texts, every=True), sum(read)
    read.clear()
    assert added(texts) == whole and sum(map(len, whole)) > 100
    assert sum(read) < all_read / 3
    assert [added([t])[0] for t in texts[:40]] == whole[:40]  # whatever else shares a batch
    read.clear()
    assert added(["no digit here " * 1000, ""]) == [[], []] and not read


def held_out(spark, query, column):
    rows = query(spark, "/root/testdata/sf0.01").join(spark.read.parquet("/root/testdata/sf0.01/labels.parquet"), "doc_id")
    return [(r.held_out, r.score, r[column], r.predicted) for r in rows.collect()]


def auc(pairs):
    pos, neg = [s for s, y in pairs if y], [s for s, y in pairs if not y]
    return sum((a > b) + 0.5 * (a == b) for a in pos for b in neg) / (len(pos) * len(neg))


def test_quality_held_out(spark, edge, empty):
    got = held_out(spark, quality.query, "quality")
    assert auc([(s, y) for h, s, y, _ in got if h]) > 0.97 and all(0 <= s <= 1 for _, s, _, _ in got)
    labels = spark.createDataFrame([(0, None), (None, 1)], "doc_id long, quality int")
    assert quality.classify(edge, labels).count() == len(EDGE) + 1
    assert quality.classify(empty, labels).count() == 0


def test_trees_split_and_flatten():
    rng = np.random.default_rng(0)
    x = rng.random((600, 3))
    y = ((x[:, 0] > 0.5) ^ (x[:, 1] > 0.5)).astype(float)
    f = gbdt.fit(x, y, trees=30)
    assert ((f.probability(x) > 0.5) == y).mean() > 0.95
    assert gbdt.fit(x, np.ones(600)).probability(x[:2]) == pytest.approx([600.5 / 601] * 2)


def plain_toxicity(docs, labels):
    """Scores and evidence by dense vectors over every term of the examples."""
    cut = lambda t: [w[:4] for w in (t or "").encode().translate(toxicity._SPLIT).split()]
    df = Counter(w for _, t in docs for w in set(cut(t)))
    y = {d: v for d, v in labels if v is not None and zlib.crc32(str(d).encode()) % 4 != 2}
    ex = sorted(d for d, _ in docs if d in y)
    text = dict(docs)
    dims = {w: i for i, w in enumerate(sorted({w for d in ex for w in cut(text[d])}))}
    idf = np.array([np.log((len(docs) + 1) / (df[w] + 0.5)) for w in dims])

    def vector(t):
        v = np.zeros(len(dims))
        for w, n in Counter(cut(t)).items():
            if w in dims:
                v[dims[w]] = n * idf[dims[w]]
        return v / (np.sqrt((v * v).sum()) or 1)

    m, lab = np.array([vector(text[d]) for d in ex]), np.array([float(y[d]) for d in ex])

    def near(c, k=10):
        return [j for j in np.lexsort((ex, -np.round(c, 12))) if c[j] > 0][:k]

    def vote(c, js):
        w = 1 / (1.05 - np.minimum(c[js], 1))
        return (w * lab[js]).sum() / w.sum()

    prior, votes = (lab.sum() + 0.5) / (len(lab) + 1), []
    for e in range(len(ex)):
        c = m @ m[e]
        c[e] = 0
        votes.append(vote(c, js) if (js := near(c)) else np.nan)
    votes = np.array(votes)
    alone = np.isnan(votes)
    order = np.argsort(votes[~alone], kind="stable")
    steps = toxicity.isotonic(votes[~alone][order], lab[~alone][order])
    rate = (lab[alone].sum() + prior) / (alone.sum() + 1)
    out = {}
    for d, t in docs:
        c = m @ vector(t)
        js = near(c)
        out[d] = (float(np.interp(vote(c, js), *steps)) if js else rate, [(ex[j], c[j]) for j in js[:3]])
    return out


def test_toxicity_equals_dense_vectors(spark, edge, empty):
    docs = [(r.doc_id, r.text) for r in common.table(spark, SF, "documents").collect()]
    want = plain_toxicity(docs, [(r.doc_id, r.toxic) for r in common.table(spark, SF, "labels").collect()])
    got = {r.doc_id: r for r in toxicity.query(spark, SF).collect()}
    assert set(got) == set(want)
    for d, (score, evidence) in want.items():
        assert got[d].score == pytest.approx(score, abs=1e-9)
        assert [e.doc_id for e in got[d].evidence] == [e for e, _ in evidence]
        assert [e.cosine for e in got[d].evidence] == pytest.approx([c for _, c in evidence], abs=1e-9)
    assert all(got[d].evidence for d, t in docs if t and len(t.split()) > 20)
    assert auc([(r.score, y) for h, y, r in [(got[r.doc_id].held_out, r.toxic, got[r.doc_id]) for r in common.table(spark, SF, "labels").collect()] if h]) > 0.75
    labels = spark.createDataFrame([(0, None), (3, 1)], "doc_id long, toxic int")
    assert {r.score for r in toxicity.score(edge, toxicity.fit(edge, labels)).collect()} == {0.75}
    assert toxicity.score(edge, toxicity.fit(edge, labels)).count() == len(EDGE) + 1
    assert toxicity.score(empty, toxicity.fit(empty, labels)).count() == 0


def test_training_texts_are_bounded_by_labels(spark):
    """Repeated identifiers give one text each, whatever the order of rows."""
    rows = [(i % 7, f"text {i}", "en", "s", 1) for i in range(700)]
    chosen = spark.createDataFrame([(i, i % 2) for i in range(5)], "doc_id long, label int")
    take = lambda rs: {(r.doc_id, r.text, r.label) for r in quality.training_texts(spark.createDataFrame(rs, DOC), chosen).collect()}
    assert len(take(rows)) == 5 and take(rows) == take(rows[::-1])


def test_block_maxima_find_the_nearest():
    rng = np.random.default_rng(1)
    for n, terms in ((300, 40), (1000, 200), (3, 5)):
        w = np.where(rng.random((n, terms)) < 0.1, rng.random((n, terms)), 0)
        w /= np.maximum(np.sqrt((w * w).sum(1, keepdims=True)), 1e-9)
        vectors = [(np.flatnonzero(r), r[r > 0]) for r in w]
        ix = toxicity.Index({b"t%d" % i: i for i in range(terms)}, np.ones(terms), np.zeros(n), np.arange(n)).build(vectors)
        for _ in range(60):
            ids = np.sort(rng.choice(terms, min(terms, rng.integers(1, 30)), replace=False))
            q = rng.random(len(ids)) ** 3
            q /= np.sqrt((q * q).sum())
            but = int(rng.integers(-1, n))
            found, cos = ix.nearest(ids, q, 7, but)
            c = w[:, ids] @ q
            want = [j for j in np.lexsort((np.arange(n), -np.round(c, 12))) if c[j] > 0 and j != but][:7]
            assert found.tolist() == want and cos == pytest.approx(c[want])


def test_isotonic_rises():
    x, y = toxicity.isotonic(np.array([0.1, 0.2, 0.3, 0.9]), np.array([0, 1, 0, 1.0]))
    assert (np.diff(x) > 0).all() and (np.diff(y) >= 0).all()


def test_neighbours_recall_and_edges(spark):
    rng = np.random.default_rng(3)
    v = rng.standard_normal((900, 16)).astype("float32")
    v[200:260] = v[200]
    rows = [(i, [float(c) for c in x], i % 3) for i, x in enumerate(v)]
    rows += [(1000, None, 0), (1050, [0.0] * 16, 0), (1100, [float("nan")] + [1.0] * 15, 0), (1150, [None] + [1.0] * 15, 0), (None, [1.0] * 16, 0), (1200, [1.0, 2.0], 0), (1201, [2.0, 1.0], 0), (1250, [], 0)]
    df = spark.createDataFrame(rows, "vec_id long, embedding array<float>, dim int")
    found = ann.search(ann.build_index(df, shard=300), df.where("vec_id % 50 = 0"))
    got = {}
    for r in found.collect():
        got.setdefault(r.query_id, []).append((r["rank"], r.vec_id, r.score))
    n = np.linalg.norm(v.astype(float), axis=1)
    hit = 0
    for q in range(0, 900, 50):
        s = v.astype(float) @ v[q].astype(float) / (n * n[q])
        s[q] = -9
        want = np.lexsort((np.arange(900), -np.round(s, 12)))[:5].tolist()
        hit += len(set(want) & {x[1] for x in got[q]})
        assert [x[0] for x in sorted(got[q])] == [1, 2, 3, 4, 5]
        for _, i, score in got[q]:
            assert score == pytest.approx(s[i], abs=1e-12)
    assert hit / 90 >= 0.9
    assert [x[1] for x in sorted(got[200])] == [201, 202, 203, 204, 205]
    assert got[1200] == [(1, 1201, pytest.approx(0.8))] and not {1000, 1050, 1100, 1150, 1250, None} & set(got)
    assert ann.search(ann.build_index(df.limit(0)), df).count() == 0


def test_perspectives(spark):
    turns = [("c", 0, "system", "S"), ("c", 1, "ann", "hi"), ("c", 2, "bob", "yo"), ("c", 3, None, None), ("d", 0, "system", "only"), (None, 0, "ann", "x"), ("c", 1, "ann", "hi")]
    df = spark.createDataFrame(turns, "conv_id string, turn int, role string, text string").withColumn("part", F.lit(9))
    out = chat.rotate(df).collect()
    assert {(r.conv_id, r.perspective) for r in out} == {("c", "ann"), ("c", "bob"), ("c", "unknown"), (None, "ann")}
    for p in ("ann", "bob", "unknown"):
        mine = sorted((r for r in out if r.conv_id == "c" and r.perspective == p), key=lambda r: r.start)
        text = "".join(r.segment for r in mine)
        assert [r.start for r in mine] == list(np.cumsum([0, *[len(r.segment) for r in mine[:-1]]]))
        for r in mine:
            assert r.trained == (r.role == "assistant")
            if r.trained:
                assert text[r.mask_start : r.mask_end].endswith("<|end|>") and not text[r.mask_start : r.mask_end].startswith("<|ass")
    assert chat.rotate(df.limit(0)).count() == 0


def test_the_tagger_runs_as_a_graph():
    from domrank.llm import scans

    x = np.random.default_rng(5).integers(0, pii.N_CLASSES, (7, 40))
    whole = pii.Tagger(seed=2)
    tagger = whole.light()
    assert scans.session(tagger.graph) is not None
    e, lead = tagger.likelihoods(x)
    want = whole.emissions(x)[0]
    assert np.abs(e.transpose(1, 0, 2) - want).max() < 1e-4
    assert np.abs(tagger.by_numpy(x).transpose(2, 0, 1) - want).max() < 1e-4
    assert np.abs(lead - (want[:, :, 1:].max(axis=2) - want[:, :, 0]).max(axis=1)).max() < 1e-4
