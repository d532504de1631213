import itertools

import corpus_pipeline
import numpy as np
from grovespan.llm import near_copies, simhash


def words(n, start=0):
    return [f"w{k}" for k in range(start, start + n)]


def plain_set(text):
    w = text.lower().split()
    return {tuple(w[k : k + 5]) for k in range(len(w) - 4)} or {tuple(w)}


def test_near_copies_of_similarity_go(spark):
    base = words(200)
    one, far = list(base), list(base)
    for k in (50, 100, 150):
        one[k] = f"x{k}"  # 15 of 196 shingles differ: similarity 0.86
    for k in range(10, 200, 15):
        far[k] = f"y{k}"  # below 0.8
    texts = [" ".join(t) for t in (base, one, far, words(200, 1000))] + ["one two", "One  two", "", None]
    assert simhash.fingerprint(texts[0].encode()) ^ simhash.fingerprint(texts[1].encode()) not in (0, 1)
    df = spark.createDataFrame([(k, t, "en", "s", 0) for k, t in enumerate(texts)], "doc_id long, text string, lang string, source string, n_chars long")
    kept = sorted(r.doc_id for r in simhash.keep_first(df, similarity=0.8).collect())
    assert kept == [0, 2, 3, 4, 6]
    assert sorted(r.doc_id for r in corpus_pipeline.near_duplicates(spark, df, None).collect()) == kept


def test_a_chain_and_a_group_of_near_copies(spark):
    # texts slide by six words: neighbours are similar (0.94), the ends are not; each is another fingerprint
    texts = [" ".join(words(200, 6 * k)) for k in range(60)] + [" ".join([*words(150, 9000), f"z{k}"]) for k in range(60)]
    df = spark.createDataFrame(list(enumerate(texts)), "doc_id long, text string")
    assert sorted(r.doc_id for r in simhash.keep_first(df, similarity=0.8).collect()) == [0, 60]


def test_stage_finds_every_similar_pair(spark, sf):
    docs = spark.read.parquet(f"{sf}/documents.parquet")
    sets = {r.doc_id: plain_set(r.text) for r in docs.collect()}
    kept = {r.doc_id for r in corpus_pipeline.near_duplicates(spark, docs, sf).collect()}
    left = [(a, b) for a, b in itertools.combinations(sorted(kept), 2) if 5 * len(sets[a] & sets[b]) >= 4 * len(sets[a] | sets[b])]
    assert left == []


def test_rows_of_shared_keys_over_batches():
    import pyarrow as pa

    rows = [(1, 5), (1, 5), (2, 1), (2, 1), (2, 3), (3, 3), (4, 1), (4, 2), (4, 2), (4, 9), (5, 2), (6, 1), (6, 2), (7, 7), (7, 7)]
    for size in range(1, 16):
        batches = [pa.RecordBatch.from_arrays([pa.array(c) for c in zip(*rows[k : k + size])], names=["key", "node"]) for k in range(0, 15, size)]
        got = [p for b in near_copies._shared(iter(batches)) for p in zip(*(c.to_pylist() for c in b.columns))]
        assert got == [(2, 1), (2, 3), (4, 1), (4, 2), (4, 9), (6, 1), (6, 2)]


def families(n_texts, seed=5):
    """Texts of a common passage that one half varies at one of a few places and the other at two, each with words of its own."""
    import random

    draw = random.Random(seed)
    out = []
    for k in range(n_texts):
        w = words(120)
        for at in draw.sample(range(5, 110, 6), 1 + k % 3):
            w[at] = f"v{draw.randrange(4)}"
        out.append(" ".join(w + [f"own{k}x{j}" for j in range(draw.randrange(16))]))
    return out


def tops(n, links):
    up = list(range(n))

    def top(x):
        while up[x] != x:
            x = up[x]
        return x

    for a, b in links:
        x, y = top(a), top(b)
        up[max(x, y)] = min(x, y)
    return [top(x) for x in range(n)]


def similar(x, y):
    return 5 * len(x & y) >= 4 * len(x | y)


def test_frequent_shingles_make_no_square_of_pairs(spark):
    # 70 shingles of one passage in each text, which make none similar; all share them with all
    texts = [" ".join([*words(74), *(f"u{k}x{j}" for j in range(20))]) for k in range(600)]
    hashes = [np.unique(near_copies.shingle_hashes(t.encode(), 5)) for t in texts]
    sets = spark.createDataFrame([(k, len(h), h.tobytes()) for k, h in enumerate(hashes)], "node long, n long, shingles binary")
    members = sets.selectExpr("node", "struct(node, node AS fp, n) AS x", "node AS label")
    assert near_copies.rare_pairs(near_copies.ranked(sets, 0.7), members, 0.7, lambda df: df).count() == 0
    assert near_copies.rare_pairs(near_copies.ranked(sets, 0.7, hot_above=1000), members, 0.7, lambda df: df).count() == 0


def test_rare_and_frequent_shingles_find_every_link(spark):
    texts = families(240)
    hashes = [np.unique(near_copies.shingle_hashes(t.encode(), 5)) for t in texts]
    plain = [set(h.tolist()) for h in hashes]
    want = tops(len(texts), [(a, b) for a, b in itertools.combinations(range(len(texts)), 2) if similar(plain[a], plain[b])])
    assert 1 < len(set(want)) < len(texts)
    sets = spark.createDataFrame([(k, len(h), h.tobytes()) for k, h in enumerate(hashes)], "node long, n long, shingles binary")
    members = sets.selectExpr("node", "struct(node, node AS fp, n) AS x", "node AS label")
    rows = sets.selectExpr("7L AS key", "node", "node AS fp", "n", "node AS label")
    for hot_above in (1, 20, 1000):
        picked = near_copies.ranked(sets, 0.8, hot_above)
        pairs = [(r.x.node, r.y.node) for r in near_copies.rare_pairs(picked, members, 0.8, lambda df: df).collect()]
        edges = [(r.a, r.b) for r in near_copies.hot_edges(picked, rows, 0.8).collect()]
        assert all(similar(plain[a], plain[b]) for a, b in edges) and len(edges) < len(texts)
        assert tops(len(texts), [p for p in pairs if similar(plain[p[0]], plain[p[1]])] + edges) == want


def test_forests_over_batches():
    import pyarrow as pa

    texts = families(60)
    sets = [np.unique(near_copies.shingle_hashes(t.encode(), 5)).view(np.int64).tolist() for t in texts]
    labels = [k // 2 for k in range(60)]  # pairs of texts are one component before
    rows = [(key, k, len(sets[k]), labels[k], sets[k]) for key in (1, 2, 3) for k in range(60) if key < 3 or k % 4 == 0]
    types = [pa.int64()] * 4 + [pa.list_(pa.int64())]
    known = [(k, k + 1) for k in range(0, 60, 2)]
    want = tops(60, known + [(a, b) for a, b in itertools.combinations(range(60), 2) if similar(set(sets[a]), set(sets[b]))])
    for size in (1, 7, 61, 200):
        batches = [pa.RecordBatch.from_arrays([pa.array(c, type=t) for c, t in zip(zip(*rows[k : k + size]), types)], names=["key", "fp", "n", "label", "hot"]) for k in range(0, len(rows), size)]
        got = [e for b in near_copies._forests(iter(batches), 0.8) for e in zip(*(c.to_pylist() for c in b.columns))]
        assert tops(60, known + got) == want and len(got) < 75


def test_workers_give_arrow_memory_back(monkeypatch):
    import pyarrow as pa

    from grovespan.llm import common

    said = []

    class Pool:
        def release_unused(self):
            said.append("released")

    def work(batches):
        held = [*batches]
        yield from held
        said.append("done")

    monkeypatch.setattr(pa, "default_memory_pool", Pool)
    assert list(common.tidy(work)(iter([1, 2]))) == [1, 2] and said == ["released", "done", "released"]


def test_small_tables_between_go_to_few_files(spark, monkeypatch):
    from pathlib import Path

    from grovespan.llm import common

    seen = []
    leave = common.Workspace.__exit__

    def look(self, *what):
        folder = Path(self.folder.removeprefix("file:"))
        seen.extend(len([*folder.glob(f"{k}/part-*")]) for k in range(2, self._count + 1))
        leave(self, *what)

    monkeypatch.setattr(common.Workspace, "__exit__", look)
    texts = families(400)
    df = spark.createDataFrame(list(enumerate(texts)), "doc_id long, text string")
    want = sorted(r.doc_id for r in simhash.keep_first(df, similarity=0.8).select("doc_id").collect())
    seen.clear()
    conf = {"spark.sql.shuffle.partitions": "61", "spark.sql.adaptive.coalescePartitions.enabled": "false"}
    before = {k: spark.conf.get(k) for k in conf}
    try:
        for k, v in conf.items():
            spark.conf.set(k, v)
        assert sorted(r.doc_id for r in simhash.keep_first(df, similarity=0.8).select("doc_id").collect()) == want
    finally:
        for k, v in before.items():
            spark.conf.set(k, v)
    assert len(seen) > 5 and max(seen) <= 2 * spark.sparkContext.defaultParallelism


def test_tables_of_many_rows_have_as_many_files_as_their_rows_are_worth(spark):
    from grovespan.llm import common

    with common.Workspace(spark, "files") as space:
        wide = spark.range(0, 1000, 1, 90)
        assert space.gathered(wide).rdd.getNumPartitions() == 90  # nothing known of its rows
        space.suit(50 * common.FILE_ROWS + 1)
        assert space.gathered(wide).rdd.getNumPartitions() == 51
        assert sorted(r.id for r in space.stored(wide).collect()) == list(range(1000))


def test_tasks_drop_what_other_kinds_kept():
    from grovespan.llm import bpe, common

    ids = bpe.coder(bpe.public_tokenizer()).encode("some words")
    assert list(common.tidy(iter, bpe.CODERS)([1])) == [1] and common.kept(bpe.CODERS)
    assert list(common.tidy(iter)([1])) == [1] and not common.kept(bpe.CODERS)
    assert bpe.coder(bpe.public_tokenizer()).encode("some words") == ids


def test_a_kept_text_is_sent_to_the_encoder_once(spark):
    from grovespan.llm import bpe

    df = spark.createDataFrame([(1, "one two"), (2, None), (3, "")], "doc_id long, text string")
    out, ids, back = bpe.encode_texts(df, bpe.public_tokenizer(), decode=True)
    assert out._jdf.queryExecution().analyzed().children().head().output().size() == 2
    assert {r.doc_id: (r.text, len(r[ids]), r[back]) for r in out.collect()} == {1: ("one two", 2, "one two"), 2: (None, 0, ""), 3: ("", 0, "")}
    apart, ids, _ = bpe.encode_texts(df, bpe.public_tokenizer(), keep=["doc_id"])
    assert apart.columns == ["doc_id", ids] and {r.doc_id: len(r[ids]) for r in apart.collect()} == {1: 2, 2: 0, 3: 0}
