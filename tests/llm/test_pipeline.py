"""The pipeline's stages, each on what its predecessor kept."""

import re
from collections import Counter, defaultdict

import pyarrow.parquet as pq
import pytest

corpus_pipeline = pytest.importorskip("corpus_pipeline")

from veragg.llm import packing  # noqa: E402

from test_near_copies import brute_kept  # noqa: E402


def test_stages(spark, hard_dir):
    docs = spark.read.parquet(f"{hard_dir}/documents.parquet")
    kept = {}
    for name, stage in corpus_pipeline.STAGES[:-1]:
        out = stage(spark, docs, hard_dir)
        assert out.columns == docs.columns
        docs = spark.createDataFrame(out.collect(), docs.schema)
        kept[name] = {r["doc_id"]: r["text"] for r in docs.collect()}
    first, second, third, fourth = (kept[name] for name, _ in corpus_pipeline.STAGES[:-1])
    assert 900 not in first and 911 not in first and 913 in first
    assert set(third) == set(fourth) <= set(second) <= set(first) and 913 not in second
    assert len(second) > 100 and all("example.com" not in t or t not in third.values() for t in fourth.values())
    pieces = defaultdict(int)
    for r in corpus_pipeline.pack(spark, docs, hard_dir).collect():
        pieces[r["doc_id"]] += r["length"]
    assert set(pieces) == set(fourth)


def brute_quality(texts):
    """Ids that the rules keep where no line is frequent on a host."""
    kept = set()
    for d, t in texts.items():
        words = re.findall(r"[^\x20\x09-\x0D]+", t or "")
        windows = Counter(tuple(words[i : i + 3]) for i in range(len(words) - 2))
        repeated = {i + k for i in range(len(words) - 2) if windows[tuple(words[i : i + 3])] > 1 for k in range(3)}
        if len(words) >= 50 and 2 * len(repeated) <= len(words):
            kept.add(d)
    return kept


def test_run_and_its_parts(spark, tiny):
    rows = corpus_pipeline.run(spark, tiny).collect()
    given = {r["doc_id"]: r["text"] for r in pq.read_table(f"{tiny}/documents.parquet").to_pylist()}
    spoken = {r["doc_id"] for r in corpus_pipeline.identify_language(spark, spark.read.parquet(f"{tiny}/documents.parquet"), tiny).collect()}
    assert spoken >= {d for d, t in given.items() if t and sum(map(str.isalpha, t)) > 40}
    good = {d: given[d] for d in brute_quality(given) & spoken}
    assert {r["doc_id"] for r in rows} == brute_kept(good)
    for d, total in {(r["doc_id"], r["doc_tokens"]) for r in rows}:
        assert sum(r["length"] for r in rows if r["doc_id"] == d) == total
        assert sorted(r["length"] for r in rows if r["doc_id"] == d) == sorted(packing.lengths(total))


def test_stages_equal_plain_versions(spark, small):
    docs = spark.read.parquet(f"{small}/documents.parquet")
    texts = {r["doc_id"]: r["text"] for r in docs.collect()}
    out = {r["doc_id"]: r["text"] for r in corpus_pipeline.apply_quality_rules(spark, docs, small).collect()}
    assert set(out) == brute_quality(texts) and all(out[d] == texts[d] for d in out)


def test_a_failed_run_goes_on(spark, tiny, monkeypatch):
    import uuid

    name, calls = uuid.uuid4().hex, []

    def counted(i, stage):
        def f(spark, docs, d):
            calls.append(i)
            if i == 3 and calls.count(3) == 1:
                raise RuntimeError("lost")
            return stage(spark, docs, d)

        return f

    want = sorted(map(tuple, corpus_pipeline.run(spark, tiny).select("doc_id", "start", "ids_crc32").collect()))
    monkeypatch.setattr(corpus_pipeline, "STAGES", [(n, counted(i, f)) for i, (n, f) in enumerate(corpus_pipeline.STAGES)])
    with pytest.raises(RuntimeError):
        corpus_pipeline.run(spark, tiny, run_id=name)
    got = corpus_pipeline.run(spark, tiny, run_id=name)
    assert calls == [0, 1, 2, 3, 3, 4] and sorted(map(tuple, got.select("doc_id", "start", "ids_crc32").collect())) == want


def test_empty(spark, empty_dir):
    assert corpus_pipeline.run(spark, empty_dir).collect() == []
