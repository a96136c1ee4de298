"""The pipeline against plain versions of its stages, and its defined cases."""

from absentia import _tokenizer_assets

import corpus_pipeline as C
from absentia.llm import packing, secrets
from absentia.llm.quality import fit_quality_model

from .test_duplicates import groups, shingles
from .test_text_operators import plain_contamination


def test_pipeline_equals_plain_version(spark, tiny):
    docs = spark.read.parquet(f"{tiny}/documents.parquet")
    labels = spark.read.parquet(f"{tiny}/labels.parquet")
    items = [(r.item_id, r.text) for r in spark.read.parquet(f"{tiny}/benchmark.parquet").collect()]
    import pyarrow as pa

    rows = [(r.doc_id, r.text) for r in docs.orderBy("doc_id").collect()]
    s = fit_quality_model(docs, labels).score(pa.array([t for _, t in rows], pa.string()))
    rows = [r for r, v in zip(rows, s) if v >= 0.3]
    sets = [shingles(t, 5) for _, t in rows]
    root = groups(len(rows), [(a, b) for a in range(len(rows)) for b in range(a) if sets[a] and sets[b] and 100 * len(sets[a] & sets[b]) >= 80 * len(sets[a] | sets[b])])
    rows = [r for i, r in enumerate(rows) if root[i] == i]
    bad = plain_contamination(rows, items)
    rows = [r for r in rows if not bad[r[0]][-1]]
    model, out = secrets.train_secret_model(), {}
    enc = packing.Encoder(_tokenizer_assets.path("byte_bpe_50k.json"), None)
    for d, t in rows:
        at, parts = 0, []
        for a, b, _ in secrets.scan_texts([t or ""], model)[1][0]:
            if a >= at:
                parts += [t[at:a], "[SECRET]"]
            at = max(at, b)
        out[d] = len(enc.ids("".join(parts) + (t or "")[at:])) + 1
    got = C.run(spark, tiny).groupBy("doc_id").agg({"length": "sum", "doc_tokens": "max"}).collect()
    assert {r.doc_id: r["sum(length)"] for r in got} == out == {r.doc_id: r["max(doc_tokens)"] for r in got}


def test_stages_keep_columns_and_odd_rows(spark, tiny, documents, odd, tmp_path):
    from .conftest import ODD

    for k, frame in enumerate((odd, documents([]), documents(ODD, "score"))):
        now = frame
        for name, stage in C.STAGES:
            then = stage(spark, now, tiny)
            if name != "packing":
                assert then.columns == now.columns
            then.write.parquet(str(tmp_path / f"{k}-{name}"))
            now = spark.read.parquet(str(tmp_path / f"{k}-{name}"))
        assert now.columns[0] == "doc_id"
