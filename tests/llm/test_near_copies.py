"""The pipeline's near-copy stage against all pairs."""

import numpy as np
import pytest

corpus_pipeline = pytest.importorskip("corpus_pipeline")

from veragg.llm import near_copies  # noqa: E402


def brute_set(text):
    words = (text or "").lower().split()
    return {" ".join(words[i : i + 5]) for i in range(max(1, len(words) - 4))} if words else set()


def brute_kept(texts):
    """Ids that stay: in order of id, what no document that stays is near."""
    kept = {}
    for d in sorted(texts):
        a = brute_set(texts[d])
        if not any(5 * len(a & b) >= 4 * len(a | b) for b in kept.values()):
            kept[d] = a
    return set(kept)


def edited(rng, words, changes):
    out = list(words)
    for at in rng.integers(0, len(out), changes):
        out[at] = f"new{rng.integers(1 << 40)}"
    return " ".join(out)


def test_all_near_copies_go_and_nothing_else(spark):
    rng, texts, d = np.random.default_rng(5), {1: "", 2: "  ", 3: "one two", 4: "One  two", 5: "one two three"}, 10
    for group in range(25):
        words = [f"w{x}" for x in rng.integers(0, 3000, rng.integers(6, 400))]
        for _ in range(8):
            texts[d] = edited(rng, words, int(rng.integers(0, 2 + len(words) // 25)))
            d += 1
    ids = rng.permutation(len(texts)).tolist()
    texts = {ids[i]: t for i, t in enumerate(texts.values())}
    docs = spark.createDataFrame([(i, t) for i, t in texts.items()], "doc_id long, text string")
    want = brute_kept(texts)
    got = [r["doc_id"] for r in corpus_pipeline.drop_near_duplicates(spark, docs, "").collect()]
    assert len(got) == len(set(got)) and set(got) == want and 40 < len(want) < 180


def test_prefixes_of_near_sets_meet():
    rng = np.random.default_rng(2)
    for n in (1, 2, 5, 9, 100, 501):
        a = np.unique(rng.integers(0, 2**63, n, dtype=np.uint64))
        for lost in range(n // 5 + 1):
            b = np.sort(rng.permutation(a)[: n - lost])
            late = np.sort(rng.permutation(a)[: n // 2])
            assert not near_copies.near(a, b) or set(near_copies.prefix(a, late)) & set(near_copies.prefix(b, late))


def test_pairs_of_the_small_table(spark, small):
    texts = {r["doc_id"]: r["text"] for r in spark.read.parquet(f"{small}/documents.parquet").select("doc_id", "text").collect()}
    docs = spark.createDataFrame([(d, texts[d]) for d in (582, 875, 643, 770, 1, 255)], "doc_id long, text string")
    got = {r["doc_id"] for r in corpus_pipeline.drop_near_duplicates(spark, docs, "").collect()}
    assert got == brute_kept({d: texts[d] for d in (582, 875, 643, 770, 1, 255)}) == {582, 643, 1}


def test_the_ring_passes_what_the_hamming_check_passes():
    rng = np.random.default_rng(7)
    diff = np.zeros((4000, 2), np.uint64)
    for k in range(80):
        bit = rng.integers(0, 128, 4000 - k * 50)
        diff[np.arange(k * 50, 4000), bit // 64] ^= np.uint64(1) << (bit % 64).astype(np.uint64)
    want = np.bitwise_count(diff).sum(axis=1) <= near_copies.DISTANCE
    assert (near_copies.ring_passes(diff) == want).all() and 0 < want.sum() < 4000


def test_fingerprints_of_near_sets_are_near():
    rng, worst = np.random.default_rng(8), 0
    for _ in range(300):
        n = int(rng.integers(46, 900))
        a = np.unique(rng.integers(0, 2**63, n, dtype=np.uint64))
        lost = int(len(a) * 0.111)
        b = np.unique(np.concatenate([a[rng.permutation(len(a))[lost:]], rng.integers(0, 2**63, lost, dtype=np.uint64)]))
        x, y = near_copies.print_of(a), near_copies.print_of(b)
        worst = max(worst, sum((p ^ q).bit_count() for p, q in zip(x, y)))
    assert 20 < worst <= near_copies.DISTANCE


@pytest.mark.parametrize("block, rows", [(2048, 10_000), (16, 10_000), (2048, 3), (40, 50)])
def test_nodes_of_a_key_meet_in_blocks(spark, block, rows):
    rng = np.random.default_rng(3)
    base, nodes = int(rng.integers(0, 2**62)), []
    for i in range(300):
        k = int(rng.choice([0, 1, 2, *range(10, 60)], p=[0.3, 0.2, 0.1, *[0.008] * 50]))
        halves = [base ^ int(rng.integers(0, 2**22)) for _ in range(2)] if i % 2 else rng.integers(0, 2**62, 2).tolist()
        nodes.append((k, i, int(rng.integers(50, 80)), *halves))
    near_by = {(a, b) for k, a, m, x, y in nodes for j, b, n, v, w in nodes if k == j and a < b and 5 * m >= 4 * n and 5 * n >= 4 * m and (x ^ v).bit_count() + (y ^ w).bit_count() <= near_copies.DISTANCE}
    held = spark.conf.get("spark.sql.execution.arrow.maxRecordsPerBatch")
    spark.conf.set("spark.sql.execution.arrow.maxRecordsPerBatch", str(rows))
    try:
        shared = spark.createDataFrame(nodes, "k long, id long, size int, f long, g long")
        shared = near_copies.counted(shared, near_copies.keys_of_several(shared))
        links = near_copies.met(shared, block)
        found = {tuple(r) for r in links.collect()}
        assert found <= near_by and len(near_by) > 500 and {x for pair in found for x in pair} == {x for pair in near_by for x in pair}
        root = {r["id"]: r["root"] for r in near_copies.components_of(links).collect()}
        assert all(root[a] == root[b] for a, b in near_by)
    finally:
        spark.conf.set("spark.sql.execution.arrow.maxRecordsPerBatch", held)


@pytest.mark.parametrize("block", [8, 2048])
def test_large_components_are_exact(spark, block):
    """Documents that share keys but are near some of them only, in components that one task holds or does not hold."""
    rng, texts = np.random.default_rng(4), {}
    common = [f"c{i}" for i in range(60)]
    for d in range(90):
        words = common[: int(rng.integers(40, 60))] + [f"u{d % 20}x{i}" for i in range(int(rng.integers(5, 25)))]
        texts[d] = " ".join(words)
    docs = spark.createDataFrame(list(texts.items()), "doc_id long, text string")
    want = brute_kept(texts)
    assert {r["doc_id"] for r in near_copies.representatives(docs, block).collect()} == want and 10 < len(want) < 80


def test_the_bitmap_of_keys_loses_none(spark):
    keys = np.random.default_rng(1).integers(-(2**63), 2**63 - 1, 3000)
    bits = near_copies.shared_bits(spark.createDataFrame([(int(k),) for k in keys], "__k long"))
    at = keys.view(np.uint64) & np.uint64(near_copies.KEY_BITS - 1)
    assert ((bits[at >> np.uint64(6)] >> (at & np.uint64(63))) & np.uint64(1) == 1).all() and np.bitwise_count(bits).sum() == len(np.unique(at))
