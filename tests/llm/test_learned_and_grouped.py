"""op4 to op6 against held-out rows and brute force."""

import re
import zlib
from collections import Counter, defaultdict

import numpy as np
import pytest
import xxhash

from veragg.llm import language_id, queries, sharding, simhash

WORD = re.compile(r"[^\x20\x09-\x0D]+")


def test_language_held_out(spark, small):
    rows = queries.op4_language_id(spark, small).join(spark.read.parquet(f"{small}/documents.parquet").select("doc_id", "lang"), "doc_id").collect()
    assert all(r["held_out"] == (zlib.crc32(str(r["doc_id"]).encode()) % 4 == 2) for r in rows)
    unseen = [r for r in rows if r["held_out"]]
    assert len(unseen) > 100 and sum(r["lang_pred"] == r["lang"] for r in unseen) / len(unseen) > 0.97
    assert all(0 <= r["score"] <= 1 for r in rows)


def test_language_hard_cases(spark, hard_dir, hard_rows):
    got = defaultdict(list)
    for r in queries.op4_language_id(spark, hard_dir).collect():
        got[r["doc_id"]].append((r["lang_pred"], r["score"]))
    for d in (900, 901, 902, 911):
        assert got[d] == [("und", 0.0)]
    assert sum(map(len, got.values())) == len(hard_rows) and got[910][0][0] != "und"


def test_language_sums_match_a_plain_loop(spark, small):
    docs = spark.read.parquet(f"{small}/documents.parquet").limit(300)
    model = language_id.learn(docs, language_id.Settings(bits=10))
    texts = ["Eine kurze Probe", "x", "é" * 700_000 + " fin"]
    langs, _ = language_id.score(texts, model)
    for text, lang in zip(texts, langs):
        sums = np.zeros(len(model.languages))
        for b in language_id.buckets(language_id._points(text), (1, 2, 3), 10):
            sums += model.log_p[b].sum(axis=0, dtype=np.float64)
        assert model.languages[int(sums.argmax())] == lang


def test_learning_counts_what_a_plain_loop_counts(spark):
    rows = [(i, t, lang) for i, (t, lang) in enumerate([("Der Hund", "de"), ("the dog", "en"), ("the cat 12", "en"), (None, "en"), ("ohne", None), ("Katze", "de")])]
    docs = spark.createDataFrame(rows, "doc_id long, text string, lang string")
    model = language_id.learn(docs, language_id.Settings(bits=8, orders=(1, 2), smoothing=0.5))
    mask, counts = (1 << 64) - 1, {"de": [0.5] * 256, "en": [0.5] * 256}
    for _, t, lang in rows:
        for n in (1, 2) if t and lang else ():
            said = f" {t.lower()} "
            for i in range(len(said) - n + 1):
                mixed = 0
                for c in said[i : i + n]:
                    mixed = (mixed ^ ord(c)) * 0x9E3779B97F4A7C15 & mask
                    mixed ^= mixed >> 29
                counts[lang][(mixed * 0xBF58476D1CE4E5B9 & mask) >> 56] += 1
    assert model.languages == ("de", "en")
    for j, lang in enumerate(model.languages):
        assert np.allclose(model.log_p[:, j], np.log(np.array(counts[lang]) / sum(counts[lang])), atol=1e-6)


def test_too_many_labels_are_an_error(spark):
    docs = spark.createDataFrame([(i, "text", f"l{i}") for i in range(6)], "doc_id long, text string, lang string")
    assert len(language_id.learn(docs, language_id.Settings(most_languages=6)).languages) == 6
    with pytest.raises(ValueError):
        language_id.learn(docs, language_id.Settings(most_languages=5))


def test_smallest_capacity():
    rng = np.random.default_rng(5)
    for _ in range(60):
        sizes, k = rng.integers(1, 30, rng.integers(1, 12)).tolist(), int(rng.integers(1, 5))

        def greedy(c):
            used, fill = 1, 0
            for s in sizes:
                if s > c:
                    return 99
                used, fill = (used + 1, s) if fill + s > c else (used, fill + s)
            return used

        best = next(c for c in range(1, 10**6) if greedy(c) <= k)
        assert sharding.smallest_capacity(sizes, k) == best
        at = [0, *sharding.cuts(sizes, k), len(sizes)]
        assert at == sorted(at) and max(sum(sizes[a:b]) for a, b in zip(at, at[1:])) <= best


def loads(groups, begins):
    out = [0] * (len(begins) + 1)
    for digest, size in groups.items():
        out[sum(b <= digest for b in begins)] += size
    return out


@pytest.mark.parametrize("kind", ["even", "steep", "giant"])
def test_cuts_are_those_of_all_groups(spark, kind):
    import hashlib

    rng = np.random.default_rng(11)
    n = {"even": 700, "steep": 300, "giant": 400}[kind]
    sizes = {"even": rng.integers(1, 40, n), "steep": rng.integers(1, 6, n) ** 6, "giant": np.where(np.arange(n) % 150 == 7, 9_000, rng.integers(1, 30, n))}[kind].tolist()
    texts = [f"{i}" + "x" * s for i, s in enumerate(sizes)] + ["0x"] * 5
    docs = spark.createDataFrame(list(enumerate(texts)), "doc_id long, text string")
    groups = defaultdict(int)
    for t in texts:
        groups[hashlib.sha256(t.encode()).hexdigest()] += len(t) + 1
    exact = sharding.smallest_capacity([groups[k] for k in sorted(groups)], 8)
    for first, more in ((1, 1), (3, 2)):
        got = loads(groups, sharding.plan(docs, 8, first, more))
        assert max(got) <= exact and sum(got) == sum(groups.values())


def test_shards(spark, hard_dir, hard_rows):
    import hashlib

    rows = queries.op5_sharding(spark, hard_dir).collect()
    want = Counter((d, len((t or "").encode()) + 1, zlib.crc32((t or "").encode())) for d, t, _, _ in hard_rows)
    assert Counter((r["doc_id"], r["size"], r["text_crc32"]) for r in rows) == want
    by, shard_of = defaultdict(list), defaultdict(set)
    for r in rows:
        by[r["shard"]].append(r)
        shard_of[r["text_crc32"]].add(r["shard"])
    assert set(by) <= set(range(8)) and all(len(x) == 1 for x in shard_of.values())
    for x in by.values():
        assert sorted(r["slot"] for r in x) == list(range(len(x)))
    groups = defaultdict(int)
    for _, t, _, _ in hard_rows:
        groups[hashlib.sha256((t or "").encode()).hexdigest()] += len((t or "").encode()) + 1
    assert max(sum(r["size"] for r in x) for x in by.values()) == sharding.smallest_capacity([groups[k] for k in sorted(groups)], 8)


def brute_print(text):
    words = WORD.findall(re.sub("[A-Z]", lambda m: m[0].lower(), text or ""))
    if not words:
        return 0
    shingles = [" ".join(words[i : i + 4]) for i in range(max(1, len(words) - 3))]
    ones = [0] * 64
    for s in shingles:
        h = xxhash.xxh64_intdigest(s.encode(), 42)
        for b in range(64):
            ones[b] += h >> b & 1
    return sum(1 << b for b in range(64) if 2 * ones[b] > len(shingles))


def brute_components(prints):
    root = {d: d for d, _ in prints}

    def find(x):
        while root[x] != x:
            x = root[x]
        return x

    for i, (a, x) in enumerate(prints):
        for b, y in prints[:i]:
            if (x ^ y).bit_count() <= 4:
                p, q = sorted((find(a), find(b)))
                root[q] = p
    return {d: find(d) for d, _ in prints}


def test_simhash(spark, hard_dir, hard_rows):
    rows = queries.op6_simhash(spark, hard_dir).collect()
    assert len(rows) == len(hard_rows)
    prints = {d: brute_print(t) for d, t, _, _ in hard_rows if d is not None}
    want = brute_components(sorted(prints.items()))
    got = {r["doc_id"]: (r["fingerprint"], r["component_id"]) for r in rows if r["doc_id"] is not None}
    assert got == {d: (f"{p:016x}", want[d]) for d, p in prints.items()}


def test_dense_groups_in_blocks(spark):
    rng = np.random.default_rng(3)
    centre, fps = rng.integers(0, 2**63, 3, dtype=np.uint64), []
    for c in centre:
        for _ in range(120):
            x = int(c)
            for b in rng.integers(0, 64, 5):
                x ^= 1 << int(b)
            fps.append(x)
    fps = sorted(set(fps) | {int(x) for x in rng.integers(0, 2**63, 200, dtype=np.uint64)})
    nodes = spark.createDataFrame([(x - (1 << 64) if x >= 1 << 63 else x,) for x in fps], "fp long")
    want = brute_components([(i, x) for i, x in enumerate(fps)])
    for block in (16, 2048):
        root = {r["v"]: r["root"] for r in simhash.components(simhash.links(nodes, block=block)).collect()}
        sign = [x - (1 << 64) if x >= 1 << 63 else x for x in fps]
        mine, theirs = defaultdict(set), defaultdict(set)
        for i, x in enumerate(sign):
            mine[root.get(x, x)].add(i)
            theirs[want[i]].add(i)
        assert sorted(map(sorted, mine.values())) == sorted(map(sorted, theirs.values()))


def test_ring_keys_hold_every_near_pair():
    rng = np.random.default_rng(8)
    rings = [simhash.ring_for(n) for n in (10, 10**5, 10**7, 10**9, 10**11)] + [simhash.Ring(9, 4), simhash.Ring(11, 8), simhash.Ring(12, 12), simhash.Ring(7, 3, 3)]
    for ring in rings:
        masks = np.array([k.mask for k in ring.keys()], np.uint64)
        diff = np.zeros(2000, np.uint64)
        for _ in range(ring.distance):
            diff ^= np.uint64(1) << rng.integers(0, 64, 2000).astype(np.uint64)
        assert ((diff[:, None] & masks[None, :]) == 0).any(axis=1).all()
        # The budgets hold for every pattern, and a key fixes as many segments as the chain has beyond its budget.
        assert all(sum(p < n for p in w) <= ring.budget(n) for w in ring.patterns() for n in range(1, ring.chain + 1))
    assert [len(r.keys()) for r in rings[:5]] == sorted(len(r.keys()) for r in rings[:5])


def test_ring_loses_no_link():
    rng = np.random.default_rng(1)
    for m in (6, 7, 9):
        diff = np.zeros(4000, np.uint64)
        for k in range(4):
            diff ^= np.uint64(1) << rng.integers(0, 64, 4000).astype(np.uint64)
        assert simhash.ring_passes(diff, m).all()
        assert simhash.ring_passes(rng.integers(0, 2**63, 4000, dtype=np.uint64), m).mean() < 0.02


def test_components_on_a_long_path(spark):
    edges = spark.createDataFrame([(i, i + 1) for i in range(300)] + [(1000, 1000 + i) for i in range(1, 200)], "a long, b long")
    root = {r["v"]: r["root"] for r in simhash.components(edges).collect()}
    assert all(root.get(i, 0) == 0 for i in range(301)) and all(root[1000 + i] == 1000 for i in range(1, 200))


def test_one_of_each_group_stays(spark, hard_dir, hard_rows):
    docs = spark.read.parquet(f"{hard_dir}/documents.parquet")
    kept = [r["doc_id"] for r in simhash.representatives(docs).collect()]
    prints = {d: brute_print(t) for d, t, _, _ in hard_rows if d is not None}
    want = brute_components(sorted(prints.items()))
    assert sorted(d for d in kept if d is not None) == sorted(set(want.values())) and kept.count(None) == 2


@pytest.mark.parametrize("rows", [1, 2, 3, 7, 50, 333])
def test_links_over_several_arrow_batches(spark, rows):
    rng = np.random.default_rng(6)
    fps = set()
    for c in rng.integers(0, 2**63, 150, dtype=np.uint64).tolist():
        fps |= {c, c ^ (1 << int(rng.integers(0, 64))), c ^ (7 << int(rng.integers(0, 60)))}
    fps = sorted(fps)
    sign = [x - (1 << 64) if x >= 1 << 63 else x for x in fps]
    nodes = spark.createDataFrame([(x,) for x in sign], "fp long")
    held = spark.conf.get("spark.sql.execution.arrow.maxRecordsPerBatch")
    spark.conf.set("spark.sql.execution.arrow.maxRecordsPerBatch", str(rows))
    try:
        root = {r["v"]: r["root"] for r in simhash.components(simhash.links(nodes)).collect()}
    finally:
        spark.conf.set("spark.sql.execution.arrow.maxRecordsPerBatch", held)
    want, mine, theirs = brute_components(list(enumerate(fps))), defaultdict(set), defaultdict(set)
    for i, x in enumerate(sign):
        mine[root.get(x, x)].add(i)
        theirs[want[i]].add(i)
    assert sorted(map(sorted, mine.values())) == sorted(map(sorted, theirs.values()))


def test_many_clusters_with_default_settings(spark):
    rng = np.random.default_rng(9)
    centres = np.unique(rng.integers(0, 2**63, 20_000, dtype=np.uint64))
    fps, of = [centres], [np.arange(len(centres))]
    for _ in range(4):
        flips = np.zeros(len(centres), np.uint64)
        for _ in range(2):
            flips ^= np.uint64(1) << rng.integers(0, 64, len(centres)).astype(np.uint64)
        fps.append(centres ^ flips)
        of.append(np.arange(len(centres)))
    fps, at = np.unique(np.concatenate(fps), return_index=True)
    of = np.concatenate(of)[at]
    import pandas as pd

    nodes = spark.createDataFrame(pd.DataFrame({"fp": fps.view(np.int64)})).repartition(4)
    root = {r["v"]: r["root"] for r in simhash.components(simhash.links(nodes)).collect()}
    mine, theirs = defaultdict(set), defaultdict(set)
    for x, c in zip(fps.view(np.int64).tolist(), of.tolist()):
        mine[root.get(x, x)].add(x)
        theirs[c].add(x)
    assert sorted(map(sorted, mine.values())) == sorted(map(sorted, theirs.values()))
