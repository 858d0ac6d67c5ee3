"""The corpus pipeline, stage by stage, against plain versions of its stages."""

import zlib

from conftest import SF
from jaccard_brute import brute_components
from test_operators import brute_hits

import corpus_pipeline
from ndv.llm import bpe, quality
from ndv.llm.queries import tokenizer_file


def test_stages(spark, tmp_path):
    docs = spark.read.parquet(f"{SF}/documents.parquet")
    items = [(r.item_id, r.text) for r in spark.read.parquet(f"{SF}/benchmark.parquet").collect()]
    seen = []
    for name, stage in corpus_pipeline.STAGES:
        before = [(r.doc_id, r.text) for r in docs.collect()]
        out = stage(spark, docs, SF)
        if name != "bpe":
            assert out.columns == docs.columns
        out.write.parquet(str(tmp_path / name))
        after = spark.read.parquet(str(tmp_path / name))
        seen.append((name, before, after))
        docs = after
    kept = {name: {r.doc_id for r in after.select("doc_id").collect()} for name, _, after in seen}
    name, before, _ = seen[0]
    labels = {r.doc_id: r.quality for r in spark.read.parquet(f"{SF}/labels.parquet").collect()}
    held = [i for i, _ in before if i in labels and zlib.crc32(str(i).encode()) % 4 == 2]
    assert sum((i in kept[name]) == bool(labels[i]) for i in held) >= 0.95 * len(held)
    name, before, _ = seen[1]
    assert kept[name] == {i for i, (_, c) in brute_components(before).items() if i == c}
    name, before, _ = seen[2]
    assert kept[name] == {i for i, _ in before} - {i for i, _ in brute_hits(before, items)}
    name, before, after = seen[3]
    texts = {r.doc_id: r.text for r in after.collect()}
    assert any("[EMAIL]" in t for t in texts.values())
    assert all(texts[i] == t for i, t in before if not any(c.isdigit() or c == "@" for c in t or ""))
    v = bpe.vocabulary(tokenizer_file())
    for r in seen[4][2].collect():
        assert bytes(r.ids) == v.encode(texts[r.doc_id]) and r.n_tokens == len(r.ids) // 4


def test_cutoff_is_the_query_s():
    assert quality.CUTOFF == 0.7
    assert [n for n, _ in corpus_pipeline.STAGES] == ["quality_classifier", "ngram_jaccard_join", "benchmark_decontamination", "pii", "bpe"]
