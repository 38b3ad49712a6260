"""The pipeline against what its stages should do to a small table."""

import corpus_pipeline
from superstep.llm import bpe, mixing, pii, simhash
from superstep.llm.queries import vocabulary_path

SF = "/root/testdata/sf0.001"


def test_pipeline(spark, tmp_path):
    docs = spark.read.parquet(f"{SF}/documents.parquet")
    kept = {r.doc_id: r for r in docs.collect() if any(c.isalpha() for c in r.text or "")}
    prints = {k: simhash.fingerprint((r.text or "").encode()) for k, r in kept.items()}
    up = {k: k for k in kept}

    def root(x):
        while up[x] != x:
            x = up[x]
        return x

    for a in sorted(kept):
        for b in sorted(kept):
            if a < b and (prints[a] ^ prints[b]).bit_count() <= 3:
                x, y = root(a), root(b)
                up[max(x, y)] = min(x, y)
    kept = {k: r for k, r in kept.items() if root(k) == k}
    model = pii.bootstrap(docs.filter(docs.doc_id.isin(list(kept))))
    texts = {k: pii.masked(r.text, pii.all_spans(r.text, model)) for k, r in kept.items()}
    clean = spark.createDataFrame([(k, t, kept[k].source) for k, t in texts.items()], "doc_id bigint, text string, source string")
    copies = {r.doc_id: r.taken // r.size for r in mixing.mix(clean).collect() if r.taken}
    own = bpe.ByteBpe(vocabulary_path())
    want = sorted((k, tuple(own.encode_all([texts[k]])[0])) for k, n in copies.items() for _ in range(n))
    assert sorted((r.doc_id, tuple(r.ids)) for r in corpus_pipeline.run(spark, SF).collect()) == want


def test_stages_keep_columns_and_bear_odd_rows(spark):
    docs = spark.createDataFrame([(1, None, None, None, None), (2, "", "en", "a", 0), (3, "a plain text", "en", "a", 12), (None, "no id", "en", None, 5), (3, "a plain text", "en", "a", 12)], "doc_id bigint, text string, lang string, source string, n_chars bigint")
    for some in (docs, docs.filter("false")):
        for k, (_, stage) in enumerate(corpus_pipeline.STAGES):
            out = stage(spark, some, SF)
            assert k == len(corpus_pipeline.STAGES) - 1 or out.columns == docs.columns
            out.collect()
