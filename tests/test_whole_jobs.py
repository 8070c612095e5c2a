"""Queries on fixtures that a part of the job would not pass."""

import hashlib
import hmac

import pyarrow as pa
import pyarrow.parquet as pq

from veragg import queries


def h60(salt, key):
    return int(hashlib.md5(f"{salt}:{key}".encode()).hexdigest()[:15], 16)


def level(h):
    return 59 if h == 0 else (h & -h).bit_length() - 1


def test_multi_record_sketch_reads_every_order(spark, tmp_path):
    lines = [(o, n, o * 7 % 11, o % 5, "R" if (o + n) % 3 == 0 else "N") for o in range(250, 330) for n in (1, 2)]
    names = ("l_orderkey", "l_linenumber", "l_partkey", "l_suppkey", "l_returnflag")
    pq.write_table(pa.table(dict(zip(names, map(list, zip(*lines))))), tmp_path / "lineitem.parquet")
    cells = {}
    for *identity, flag in lines:
        key = "|".join(map(str, identity))
        for j in range(queries.R):
            at = (flag == "R", j, level(h60(j, key)))
            cells[at] = min(cells.get(at, (1 << 61,)), (h60("id", key), identity[-1], f"{key}|{flag}"))
    want = set()
    for at, (_, sensor, record) in cells.items():
        secret = hashlib.sha256(f"veragg:{sensor}".encode()).digest()
        want.add((*at, sensor, hmac.new(secret, f"q3|1|{sensor}|{record}".encode(), "sha256").hexdigest()))
    assert {tuple(r) for r in queries.QUERIES["signed_fm_multi_record"](spark, str(tmp_path)).collect()} == want


def test_join_filters_grow_with_the_keys(spark, tmp_path):
    n, without = 40_000, 3_000
    pq.write_table(pa.table({"o_orderkey": range(n)}), tmp_path / "orders.parquet")
    pq.write_table(pa.table({"l_orderkey": range(without, n), "l_returnflag": ["R"] * (n - without)}), tmp_path / "lineitem.parquet")
    for name, size in (("antijoin_size", without), ("semijoin_size", n - without)):
        got = queries.QUERIES[name](spark, str(tmp_path)).first()
        assert got["population"] == n and abs(got["filter_hits"] - size) <= 3


def test_rates_are_over_the_published_runs(spark, tiny, monkeypatch):
    asked = []
    for name in ("benign", "targeted", "safe"):
        monkeypatch.setattr(queries.experiments, name, lambda spark, d, runs=50, instances=256: asked.append((runs, instances)))
    for name in ("benign_rates", "targeted_rates", "safe_rates"):
        queries.QUERIES[name](spark, tiny)
    assert asked == [(50, 256)] * 3


def test_every_witness_has_a_public_signature(spark, tiny):
    rows = queries.QUERIES["ed25519_witnesses"](spark, tiny).collect()
    state = queries.QUERIES["signed_fm_witnesses"](spark, tiny).select("side", "instance", "level", "sensor_id").collect()
    assert sorted((r["side"], r["instance"], r["level"], r["sensor_id"]) for r in rows) == sorted(map(tuple, state))
    assert all(r["good"] for r in rows) and {r["instance"] for r in rows} == set(range(queries.R))
    print(len(rows), "witnesses,", sum(r["instance"] == 0 for r in rows), "of instance 0")
