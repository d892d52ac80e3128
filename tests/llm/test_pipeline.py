"""The stages of the corpus pipeline on the smallest tables, each on its predecessor's result."""

import corpus_pipeline
from eonseek.llm import bpe, decontaminate, language_id, minhash_dedup, pii, queries


def test_stages(spark, sf, tmp_path):
    docs = first = spark.read.parquet(f"{sf}/documents.parquet")
    seen = [{r.doc_id: r.text for r in docs.collect()}]
    for name, stage in corpus_pipeline.STAGES[:-1]:
        out = stage(spark, docs, sf)
        assert out.columns == first.columns and out.dtypes == first.dtypes, name
        out.write.parquet(str(tmp_path / name))
        docs = spark.read.parquet(str(tmp_path / name))
        seen.append({r.doc_id: r.text for r in docs.collect()})
    start, lid, near, clean, masked = seen
    dicts = language_id.train(first)
    assert lid.keys() == {i for i, t in start.items() if language_id.decide(language_id.sizes(t, dicts), sorted(dicts), language_id.MIN_MARGIN)[2]}
    # Brute force over signatures: one, the least, of each connected group.
    sig = {r.doc_id: r.sig for r in minhash_dedup.sign(spark.createDataFrame(list(lid.items()), "doc_id long, text string")).collect()}
    group = {i: i for i in sig}
    ids = sorted(sig)
    changed = True
    pairs = [(a, b) for k, a in enumerate(ids) for b in ids[k + 1 :] if sum(x == y for x, y in zip(sig[a], sig[b], strict=True)) >= minhash_dedup.MIN_MATCHES]
    while changed:
        changed = False
        for a, b in pairs:
            low = min(group[a], group[b])
            changed |= group[a] != low or group[b] != low
            group[a] = group[b] = low
    assert near.keys() == {i for i in lid if group.get(i, i) == i}
    m = decontaminate.Matcher([(r.item_id, r.text) for r in spark.read.parquet(f"{sf}/benchmark.parquet").collect()], decontaminate.ERROR_RATE)
    assert clean.keys() == {i for i, t in near.items() if not m.find(t)} and len(clean) < len(near)
    net = pii.train()
    assert masked == {i: pii.replace(t, pii.spans(pii.tag_texts(net, [t])[0], t)) for i, t in clean.items()}
    coder, got = bpe.load(bpe.default_vocabulary()), {}
    for r in corpus_pipeline.STAGES[-1][1](spark, docs, sf).orderBy("doc_id", "piece").collect():
        got.setdefault(r.doc_id, []).extend(r.tokens)
    assert got == {i: coder.encode(t).tolist() for i, t in masked.items()}
    whole = corpus_pipeline.run(spark, sf)
    assert {r.doc_id for r in whole.select("doc_id").distinct().collect()} == got.keys()


def test_registered():
    import __spark_entry__

    names = list(__spark_entry__.queries())
    assert "pipeline" in names and [n for n in names if n.startswith("op")] == list(queries.QUERIES) and len(queries.QUERIES) == 10
