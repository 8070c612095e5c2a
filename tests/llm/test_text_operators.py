"""op7 to op10 against brute force, exact round trips and the reference libraries."""

import hashlib
import re
import zlib
from collections import defaultdict

import numpy as np
import pytest

from veragg.llm import license_scan, packing, piece_encoding, pseudonyms, queries

TOKEN = re.compile(r"[^\x00-\x2F\x3A-\x60\x7B-\x7F]+")
PHRASES = {"mit license": "mit", "apache license": "apache", "general public license": "gpl"}


def by_id(df):
    out = defaultdict(list)
    for r in df.collect():
        out[r["doc_id"]].append(r)
    return out


def test_license_base(spark, hard_dir, hard_rows):
    got = by_id(queries.op7_license_scan(spark, hard_dir))
    hits = 0
    for d, t, _, _ in hard_rows:
        words = TOKEN.findall(re.sub("[A-Z]", lambda m: m[0].lower(), t or ""))
        at = [(i, label) for p, label in PHRASES.items() for i in range(len(words)) if words[i : i + len(p.split())] == p.split()]
        starts, labels = [i for i, _ in at], ",".join(sorted({x for _, x in at}))
        want = (len(words), len(at), min(starts, default=None), max(starts, default=None), labels)
        assert want in [tuple(r)[1:6] for r in got[d]]
        assert all(set(filter(None, labels.split(","))) <= set(r["labels"].split(",")) and 0 <= r["score"] <= 1 for r in got[d])
        hits += len(at)
    assert hits > 5 and sum(map(len, got.values())) == len(hard_rows)


def test_matching_statistics_and_chains():
    auto = license_scan.build((("x", "a b c d e f g h"), ("y", "q c d e z")), (("c d", "p"),))
    rng = np.random.default_rng(2)
    texts = [[auto.words[w.encode()] for w in t.split()] for t in ("c d", "a b c d e f g h", "q c d e z")]
    for _ in range(200):
        ids = rng.integers(-1, len(auto.words), 40).astype(np.int32)
        got = license_scan.scan_words(ids, auto, 1, license_scan.Settings(least_run=2))
        assert got["places"] == [(i, 0) for i in range(39) if ids[i : i + 2].tolist() == texts[0]]
        ends = set()
        for i in range(40):
            for n in range(2, 9):
                run = ids[i : i + n].tolist()
                inside = lambda r: any(t[k : k + len(r)] == r for t in texts for k in range(len(t)))
                if i + n <= 40 and inside(run) and not (i + n < 40 and inside(ids[i : i + n + 1].tolist())) and not (i and inside(ids[i - 1 : i + n].tolist())):
                    ends.add((i, i + n))
        assert ends <= {(a, b) for a, b, _ in got["matches"]}
    text = [auto.words.get(w.encode(), -1) for w in "a b c d new e f g h".split()]
    spans = license_scan.scan_words(np.array(text, np.int32), auto, 1)["spans"]
    assert spans[0][1:] == (1, 0, 9) and spans[0][0] == 1.0


def test_template_labels(spark):
    docs = spark.createDataFrame([(1, license_scan.TEMPLATES[6][1].upper()), (2, "nothing of this kind"), (3, None)], "doc_id long, text string")
    got = {r["doc_id"]: r for r in license_scan.scan(docs).collect()}
    assert got[1]["labels"] == "bsd" and got[1]["base_labels"] == "" and got[1]["score"] == 1.0 and got[1]["spans"][0]["start"] == 0
    assert got[2]["labels"] == "" and got[3]["score"] == 0.0


def test_packing_round_trip(spark, hard_dir, hard_rows):
    from tokenizers import Tokenizer

    exact = Tokenizer.from_file(queries.tokenizer_file(queries.BYTE_BPE))
    rows = queries.op8_packing(spark, hard_dir).collect()
    docs = defaultdict(list)
    for r in rows:
        docs[r["doc_id"]].append(r)
        assert r["length"] & (r["length"] - 1) == 0 and r["length"] <= 1024 and r["offset"] == 0
    assert len({r["sequence_id"] for r in rows}) == len(rows)
    for d, t, _, _ in hard_rows:
        if d in (None, 905):
            continue
        ids = np.array([*exact.encode(t or "", add_special_tokens=False).ids, 0], "<u4")
        at = 0
        for r in sorted(docs[d], key=lambda r: r["start"]):
            assert r["start"] == at and r["doc_tokens"] == len(ids) and r["ids_crc32"] == zlib.crc32(ids[at : at + r["length"]].tobytes())
            at += r["length"]
        assert at == len(ids)
    assert packing.lengths(2 * 1024 + 5) == [1024, 1024, 4, 1]


def test_pieces_equal_the_library(spark, hard_dir, hard_rows):
    import sentencepiece

    library = sentencepiece.SentencePieceProcessor(model_file=queries.tokenizer_file(queries.PIECE_BPE))
    got = by_id(queries.op9_piece_encoding(spark, hard_dir))
    for d, t, _, _ in hard_rows:
        ids = library.encode(t or "")
        want = (len(ids), hashlib.sha256(",".join(map(str, ids)).encode()).hexdigest(), hashlib.sha256(library.decode(ids).encode()).hexdigest())
        assert want in [tuple(r)[1:4] for r in got[d]] and not any(r["differs"] for r in got[d])


def test_agenda_alone_equals_the_library():
    coder = piece_encoding.PieceEncoder(queries.tokenizer_file(queries.PIECE_BPE), memory=2_000)
    rng = np.random.default_rng(4)
    letters = list("aabcdeeinorst  ▁\n.éß你\U0001f600<>0x1A")
    texts = ["".join(rng.choice(letters, rng.integers(0, 60))) for _ in range(500)] + ["  lead", "trail  ", " ", "\u0000", "aaaaaaaaaaaaaaaa" * 50]
    for t, (ids, said) in zip(texts, coder.encode_batch(texts)):
        assert ids == coder.library.encode(t) and said == ",".join(map(str, ids))
        assert coder.merge(t[:40]) == coder._merge_long(t[:40])
    assert not coder.differing


def luhn(s):
    return sum(int(c) if i % 2 == 0 else sum(divmod(2 * int(c), 10)) for i, c in enumerate(reversed(s))) % 10 == 0


def test_pseudonyms(spark, hard_dir, hard_rows):
    got = by_id(queries.op10_pseudonyms(spark, hard_dir))
    private = r"[\w.%+-]+@[\w.-]+\w|\+1 \(\d{3}\) \d{3}-\d{4}|(?<!\d)\d{16}(?!\d)|(?<![\d.])\d+\.\d+\.\d+\.\d+(?![\d.])"
    for d, t, _, _ in hard_rows:
        for r in got[d]:
            if t is None:
                assert r["text"] is None or d is None
                continue
            if d in (None, 905):
                continue
            old, new = re.findall(private, t), re.findall(private, r["text"])
            assert len(old) == len(new)
            assert re.sub(private, "", re.sub(r"1999-12-31|\d{4}-\d\d-\d\d", "", t)) == re.sub(private, "", re.sub(r"\d{4}-\d\d-\d\d", "", r["text"]))
            for a, b in zip(old, new):
                if a.isdigit():
                    assert (a != b) == luhn(a) and luhn(b) == luhn(a)
                elif a[0].isdigit() and "@" not in a:
                    assert (a != b) == all(int(x) < 256 for x in a.split(".")) and (a == b or all(int(x) < 256 for x in b.split(".")))
                else:
                    assert a != b
    r = got[909][0]
    assert (r["n_mail"], r["n_phone"], r["n_card"], r["n_ip"], r["n_date"]) == (1, 1, 1, 1, 1) and "256.1.1.1 4041894974608796" in r["text"]


@pytest.mark.parametrize("form", ["({}) {}-{}", "{}-{}-{}"])
def test_equal_values_stay_linked_and_different_ones_apart(spark, form):
    rows = [(i, f"tel {form.format(200 + i, 900 - i, f'{i:04d}')} ssn {i % 665 + 1:03d}-{i % 99 + 1:02d}-{i + 1:04d} on {i % 28 + 1:02d}/0{i % 9 + 1}/{1900 + i % 200} or {2000 + i % 100}-12-{i % 31 + 1:02d}") for i in range(300)]
    docs = spark.createDataFrame(rows + [(1000 + i, t) for i, t in rows], "doc_id long, text string")
    got = {r["doc_id"]: r["text"] for r in pseudonyms.report(docs, "k").collect()}
    assert all(got[i] == got[1000 + i] for i in range(300))
    for part in (r"tel (.*) ssn", r"ssn (\S+)"):
        new = {i: re.search(part, got[i])[1] for i in range(300)}
        old = {i: re.search(part, rows[i][1])[1] for i in range(300)}
        assert len(set(new.values())) == len(set(old.values())) and sum(new[i] == old[i] for i in range(300)) < 3
    assert {r["text"] for r in pseudonyms.report(docs, "other").collect()} != set(got.values())


def test_feistel_is_a_permutation(spark):
    from pyspark.sql import functions as F

    a, b = 21, 13
    new = spark.range(a * b).select(pseudonyms.feistel(F.col("id"), F.lit(a), F.lit(b), F.lit("k"), "t").alias("x")).collect()
    assert sorted(r["x"] for r in new) == list(range(a * b))


def plain_feistel(n, a, b, key, kind):
    left, right = divmod(n, b)
    draw = lambda i, x: int(hashlib.sha256(f"{key}:{kind}:{i}:{x}:{key}".encode()).hexdigest()[:12], 16)
    for i in range(pseudonyms.ROUNDS):
        left, right = ((left + draw(i, right)) % a, right) if i % 2 == 0 else (left, (right + draw(i, left)) % b)
    return left * b + right


def test_pseudonyms_equal_a_plain_permutation(spark):
    """Every kind against values computed apart: the number of a value, permuted, written in its format again."""
    from datetime import date, timedelta

    key = "a:key"
    rows, want = [], {}
    rng = np.random.default_rng(12)
    for i in range(40):
        p, ip, day, size = int(rng.integers(0, 10**10)), rng.integers(0, 256, 4).tolist(), date(1990, 1, 1) + timedelta(int(rng.integers(0, 9000))), int(rng.integers(13, 20))
        body = "".join(map(str, rng.integers(0, 10, size - 1)))
        card = next(body + str(c) for c in range(10) if luhn(body + str(c)))
        area, group, serial = int(rng.choice([1, 665, 667, 899])), int(rng.integers(1, 100)), int(rng.integers(1, 10_000))
        rows.append((i, f"{p:010d}"[:3] + f"-{p:010d}"[:0] + "-" + f"{p:010d}"[3:6] + "-" + f"{p:010d}"[6:] + f" | {card} | {'.'.join(map(str, ip))} | {day} | {area:03d}-{group:02d}-{serial:04d} | {day:%d/%m/%Y} | a.b{i}@Mail.example"))
        q = f"{plain_feistel(p, 100_000, 100_000, key, 'phone'):010d}"
        low = (size - 1) // 2
        new = str(plain_feistel(int(body), 10 ** (size - 1 - low), 10**low, key, "card")).zfill(size - 1)
        n = plain_feistel(((ip[0] * 256 + ip[1]) * 256 + ip[2]) * 256 + ip[3], 65_536, 65_536, key, "ip")
        first = date(1725, 1, 1)
        moved = first + timedelta(plain_feistel((day - first).days, 189, 773, key, "date"))
        m = plain_feistel(((area - 1 - (area > 666)) * 99 + group - 1) * 9_999 + serial - 1, 898 * 99, 9_999, key, "ssn")
        x = m // (99 * 9_999) + 1
        x += x >= 666
        mail = hashlib.sha256(f"{key}:mail:a.b{i}@mail.example:{key}".encode()).hexdigest()[:12]
        want[i] = f"{q[:3]}-{q[3:6]}-{q[6:]} | {next(new + str(c) for c in range(10) if luhn(new + str(c)))} | {'.'.join(str(n >> s & 255) for s in (24, 16, 8, 0))} | {moved} | {x:03d}-{m // 9_999 % 99 + 1:02d}-{m % 9_999 + 1:04d} | {moved:%d/%m/%Y} | u{mail}@Mail.example"
    docs = spark.createDataFrame(rows, "doc_id long, text string")
    assert {r["doc_id"]: r["text"] for r in pseudonyms.report(docs, key).collect()} == want


def test_long_texts_of_every_kind_and_no_key_in_plans(spark):
    rows = ["a@b" + ".c" * 20_000, "1.2." * 250_000, "a.b-c%+" * 150_000 + "@x", "(743) 555-3824 " * 40_000, "1" * 1_000_000, "x@y." * 250_000, "1.2.3.4 " * 60_000, "1999-12-31 " * 50_000, "+1 " * 300_000, "(" * 1_000_000]
    docs = spark.createDataFrame(list(enumerate(rows)), "doc_id long, text string")
    out = pseudonyms.report(docs, "very secret words")
    got = {r["doc_id"]: r for r in out.collect()}
    assert got[0]["n_mail"] == 1 and got[3]["n_phone"] == 40_000 and got[6]["n_ip"] == 60_000 and got[7]["n_date"] == 50_000 and got[4]["text"] == rows[4]
    assert "very secret" not in out._jdf.queryExecution().toString()


def test_pieces_of_a_bucket_are_numbered_and_batched(spark, hard_dir):
    rows = packing.batched(queries.op8_packing(spark, hard_dir), 4096).collect()
    by, batches = defaultdict(list), defaultdict(list)
    for r in rows:
        assert r["length"] == 1 << r["bucket"] and r["sequence_id"] == (r["bucket"] << packing.PLACE_BITS) + r["place"]
        by[r["bucket"]].append(r["place"])
        batches[r["batch"]].append(r["length"])
    assert all(sorted(p) == list(range(len(p))) for p in by.values())
    assert all(len(set(x)) == 1 and sum(x) <= 4096 for x in batches.values())
    assert sum(sum(x) < 4096 for x in batches.values()) <= len(by)


def test_what_the_agenda_gets_wrong_is_reported(spark, monkeypatch):
    import pyarrow as pa

    coder = piece_encoding.PieceEncoder(queries.tokenizer_file(queries.PIECE_BPE))
    del coder.scores["▁world"]
    texts = pa.array(["hello world", "nothing here", None, "a world  ", "hello"])
    ids = coder.encode_array(texts)
    assert [x.as_py() for x in ids] == [coder.library.encode(t.as_py() or "") for t in texts]
    assert coder.differs(texts).to_pylist() == [True, False, False, True, False]


def test_memory_is_bounded_in_bytes():
    coder = piece_encoding.PieceEncoder(queries.tokenizer_file(queries.PIECE_BPE), memory=20_000)
    rng = np.random.default_rng(3)
    for _ in range(30):
        words = ["".join(rng.choice(list("abcdefg你好"), rng.integers(1, 12))) for _ in range(50)] + ["你" * 5_000]
        coder.encode_batch([" ".join(words)])
        assert coder.young_bytes <= 40_000 and coder.parts_bytes <= 40_000 and all(len(w) <= piece_encoding.WIDE for w in [*coder.young, *coder.old, *coder.parts])
        assert sum(piece_encoding.weight(w, i) for w, i in coder.young.items()) <= coder.young_bytes


def test_chains_cover_most_words():
    """The chain of most cover, where a greedy one would take the nearer run and lose the rest."""
    auto = license_scan.build((("x", " ".join(f"w{i}" for i in range(30))),), (("c d", "p"),))
    say = lambda *parts: np.array([auto.words.get(f"w{i}".encode(), -1) for a, b in parts for i in [*range(a, b), "gap"]], np.int32)
    best = lambda ids: license_scan.scan_words(ids, auto, 1)["spans"][0]
    assert best(say((0, 10), (10, 20), (20, 30)))[0] == 1.0
    assert best(say((0, 8), (20, 24), (8, 16), (16, 30)))[0] == 1.0  # the stray run between is left out
    cover, _, start, stop = best(say((0, 5), (25, 30)))
    assert cover == 5 / 30 and stop - start == 5  # the template's gap is too wide
