import random
from collections import defaultdict

import numpy as np
import pyarrow as pa
import pytest

from edgeldp.llm import jaccard
from edgeldp.llm.arrays import buffers


def shingles(text):
    w = (text or "").encode().split()
    return {tuple(w[k : k + 5]) for k in range(len(w) - 4)} if len(w) >= 5 else ({tuple(w)} if w else set())


def brute(rows):
    sets = [shingles(t) for _, t in rows]
    links, root = [0] * len(rows), list(range(len(rows)))

    def find(i):
        while root[i] != i:
            i = root[i]
        return i

    for i in range(len(rows)):
        for j in range(i):
            a, b = sets[i], sets[j]
            if (not a and not b) or (a and b and len(a & b) >= 0.8 * len(a | b)):
                links[i] += 1
                links[j] += 1
                root[find(i)] = find(j)
    least = defaultdict(lambda: None)
    for i, (d, _) in enumerate(rows):
        if d is not None and (least[find(i)] is None or d < least[find(i)]):
            least[find(i)] = d
    return sorted(((d, least[find(i)], links[i]) for i, (d, _) in enumerate(rows)), key=str)


def edited(rng, text, edits):
    w = text.split()
    for _ in range(edits):
        w[rng.randrange(len(w))] = f"e{rng.randrange(10**6)}"
    return " ".join(w)


@pytest.fixture(scope="module")
def rows():
    rng = random.Random(9)
    word = lambda: f"w{int(rng.paretovariate(0.6))}"
    texts = [" ".join(word() for _ in range(rng.randrange(0, 90))) for _ in range(250)]
    shared = " ".join(f"p{k}" for k in range(60))
    texts += [f"{shared} {t}" for t in texts[:60]]
    base = " ".join(f"b{k}" for k in range(300))
    texts += [edited(rng, base, rng.randrange(0, 14)) for _ in range(260)]
    texts += [edited(rng, t, 1) for t in texts[60:160] if t]
    texts += texts[200:260] + [None, "", " \n", "one two", "one two", "two one", "x " * 3000]
    return [(k if k % 97 else None, t) for k, t in enumerate(texts)]


def test_join_against_all_pairs(spark, rows, monkeypatch):
    want = brute(rows)
    docs = spark.createDataFrame([(i, t, "k", 0) for i, t in rows], "doc_id long, text string, key string, links int")
    for limit, block in ((400, 2048), (20, 32)):  # the second one splits and cuts into tiles
        monkeypatch.setattr(jaccard, "LIMIT", limit)
        monkeypatch.setattr(jaccard, "GIANT", 5 * limit)
        monkeypatch.setattr(jaccard, "SALT_ROWS", 20)
        monkeypatch.setattr(jaccard, "BLOCK", block)
        got = sorted(((r.doc_id, r.class_id, r.n_links) for r in jaccard.groups(docs, 0.999999).collect()), key=str)
        assert got == want
    kept = jaccard.keep_one(docs).collect()
    assert len(kept) == len({c for _, c, _ in want if c is not None}) + sum(1 for d, c, _ in want if c is None)
    assert set(kept[0].asDict()) == {"doc_id", "text", "key", "links"}


def test_empty_table(spark):
    none = spark.createDataFrame([], "doc_id long, text string")
    assert jaccard.groups(none).count() == 0 and jaccard.keep_one(none).count() == 0


def test_repeated_rows_keep_one(spark):
    docs = spark.createDataFrame([(1, "a b c d e f"), (1, "a b c d e f"), (None, "q r s t u v"), (None, "q r s t u v")], "doc_id long, text string")
    assert sorted((r.doc_id for r in jaccard.keep_one(docs).collect()), key=str) == [1, None]
    assert sorted((r.n_links for r in jaccard.groups(docs).collect())) == [1, 1, 1, 1]


def test_runs_reach_the_recall():
    rng = np.random.default_rng(1)
    (runs, least), met, pairs = jaccard.aims(0.99), 0, 300
    for _ in range(pairs):
        same = rng.random(jaccard.COORDS) < 0.8
        a = rng.integers(0, 1 << 32, jaccard.COORDS, dtype=np.uint32)
        b = np.where(same, a, rng.integers(0, 1 << 32, jaccard.COORDS, dtype=np.uint32))
        both = np.stack([a, b])
        hit = False
        for r in range(runs if (a == b).sum() >= least else 0):
            level = [(int(jaccard.mix(np.array([r + 1], np.uint64))[0]), 0)]
            for _ in range(jaccard.DEPTH):
                after = []
                for node, used in level:
                    row, bucket, mark = jaccard._children(np.full(2, node, np.uint64), np.full(2, used, np.uint64), both)
                    left = dict(zip(bucket[row == 0].tolist(), mark[row == 0].tolist()))
                    after += [(x, left[x]) for x in bucket[row == 1].tolist() if x in left]
                level = after
            hit |= bool(level)
        met += hit
    assert met >= 0.975 * pairs
    assert jaccard.aims(0.9999) == (12, 37) and jaccard.aims(jaccard.RECALL) == (10, 38)


def test_sets_are_those_of_plain_shingles():
    texts = ["", "a", "a b c d", "a b c d e", "a b c d e f a b c d e f", "  x\ty\x0bz  "]
    sets, many = jaccard.shingle_sets(*buffers(pa.array(texts)))
    assert many.tolist() == [len(shingles(t)) for t in texts]


def test_components(spark):
    rng = random.Random(4)
    edges = [(k, k + 1) for k in range(40)] + [(100 + rng.randrange(30), 200) for _ in range(40)] + [(7, 7)]
    got = {r.node: r.least for r in jaccard.components(spark.createDataFrame(edges, "a long, b long")).collect()}
    assert all(got[k] == 0 for k in range(1, 41)) and len({got.get(k, k) for e in edges[40:-1] for k in e}) == 1


def test_pipeline_stages_against_plain_rules(spark, tmp_path):
    import corpus_pipeline as pipeline
    from edgeldp.llm import quality, toxicity

    sf = "/root/testdata/sf0.001"
    docs = spark.read.parquet(f"{sf}/documents.parquet")
    labels = spark.read.parquet(f"{sf}/labels.parquet")
    for k, (name, stage) in enumerate(pipeline.STAGES):
        before = {r.doc_id: r.text for r in docs.collect()}
        path = str(tmp_path / str(k))
        stage(spark, docs, sf).write.parquet(path)
        after = spark.read.parquet(path)
        if name == "quality_classifier":
            want = {r.doc_id for r in quality.scores(docs, quality.train(docs, labels)).collect() if r.predicted}
        elif name == "toxicity":
            want = {r.doc_id for r in toxicity.scores(docs, toxicity.train(docs, labels)).collect() if not r.predicted}
        elif name == "ngram_jaccard_join":
            want = {c for _, c, _ in brute(list(before.items()))}
        else:
            want = set(before)
        assert {r.doc_id for r in after.collect()} == want and want
        if k < 3:
            assert after.columns == docs.columns
            assert all(before[r.doc_id] == r.text for r in after.collect())
        docs = after
    assert pipeline.run(spark, sf).count() == docs.count()
