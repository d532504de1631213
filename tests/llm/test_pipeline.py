

import corpus_pipeline
from grovespan.llm import bpe, host_rules, pii

from test_llm import plain_components, plain_print, plain_shingles, plain_stats


def plain_shingles_of_words(text, n=5):
    w = (text or "").encode().lower().split()
    return {tuple(w[i : i + n]) for i in range(max(1, len(w) - n + 1))} if w else set()


def test_pipeline_equals_plain_python(spark, sf):
    docs = {r.doc_id: r for r in spark.read.parquet(f"{sf}/documents.parquet").collect()}
    stats = {d: plain_stats(r.text) for d, r in docs.items()}
    ok = {d for d, s in stats.items() if s[0] >= 10 and 100 * s[4] <= 20 * s[0]}
    verdicts = {r.doc_id: r.kept for r in host_rules.judge(spark.read.parquet(f"{sf}/documents.parquet"))[0].collect()}
    kept = {d for d in docs if verdicts[d]}
    assert kept <= ok
    order = sorted(kept)
    classes = plain_components(order, [plain_print(docs[d].text) for d in order])
    up = dict(classes)

    def top(x):
        while up[x] != x:
            x = up[x]
        return x

    sets = {d: plain_shingles_of_words(docs[d].text) for d in order}
    holders = {}
    for d in order:
        for g in sets[d]:
            holders.setdefault(g, []).append(d)
    pairs = {(a, b) for held in holders.values() for k, a in enumerate(held) for b in held[k + 1 :]}
    for a, b in pairs:
        if 5 * len(sets[a] & sets[b]) >= 4 * len(sets[a] | sets[b]):
            x, y = top(a), top(b)
            up[max(x, y)] = min(x, y)
    first = {d for d in order if top(d) == d}
    items = [plain_shingles(r.text) for r in spark.read.parquet(f"{sf}/benchmark.parquet").collect()]
    clean = {d for d in first if not any(5 * len(plain_shingles(docs[d].text) & s) >= 4 * len(s) for s in items)}
    out = {r.doc_id: r for r in corpus_pipeline.run(spark, sf).collect()}
    assert set(out) == clean and all(r.round_trip for r in out.values())
    coder = bpe.ByteBpe(bpe.public_tokenizer())
    texts, _ = pii.pseudonymise(spark.read.parquet(f"{sf}/documents.parquet"), pii.DEMO_KEY)
    for r in texts.collect():
        if r.doc_id in out:
            assert list(out[r.doc_id].ids) == coder.encode(r.text)


def test_stages_keep_columns_and_take_odd_input(spark, sf):
    assert [n for n, _ in corpus_pipeline.STAGES] == ["quality_rules", "near_duplicates", "decontamination", "personal_data", "encoding"]
    docs = spark.read.parquet(f"{sf}/documents.parquet")
    odd = docs.limit(0).unionByName(spark.createDataFrame([(None, None, None, None, None), (1, "", "en", "s", 0), (1, "", "en", "s", 0), (2, " ".join(f"w{k}" for k in range(40)), "en", "other", 3)], docs.schema))
    for df, n in ((odd, 1), (docs.limit(0), 0)):
        for _, stage in corpus_pipeline.STAGES[:-1]:
            assert stage(spark, df, sf).columns == docs.columns
            df = stage(spark, df, sf)
        assert corpus_pipeline.STAGES[-1][1](spark, df, sf).count() == n


