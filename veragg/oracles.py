"""The queries restated in DuckDB SQL, from the same hashes and formulas."""

from __future__ import annotations

from .functions.hashing import affine_pair

R = 16


def h60(salt: str, key: str) -> str:
    """Both are SQL expressions."""
    return f"('0x' || substr(md5(concat({salt}, ':', {key})), 1, 15))::BIGINT"


def level(h: str, top: int = 59) -> str:
    return f"(CASE WHEN {h} = 0 THEN {top} ELSE bit_count(({h} & -{h}) - 1) END)::INT"


ZERO = "bit_count((~bitmap & (bitmap + 1)) - 1)"


def est(total: str, r: int = R, scale: float = 1.0) -> str:
    return f"pow(2.0, ({total}) / {r}.0) / 0.77351 * {scale}"


def side_pair(by: str = "") -> str:
    """y_hat and w_hat from e(by, side, estimate)."""
    return f"{by}coalesce(max(CASE WHEN side THEN estimate END), 0.0) AS y_hat, coalesce(max(CASE WHEN NOT side THEN estimate END), 0.0) AS w_hat"


def votes(relation: str, sensor: str, identity: str, pred: str, by: str = "") -> str:
    return f"v AS (SELECT {by}{sensor} AS sensor_id, {identity} AS key, coalesce({pred}, false) AS side FROM {relation})"


def cells(relation: str, sensor: str, identity: str, pred: str, r: int = R, by: str = "", group: str = "") -> str:
    """CTEs v, p, c (cells), m (bitmaps), e (estimates), grouped by `group` besides."""
    return f"""{votes(relation, sensor, identity, pred, by)},
q AS (SELECT v.*, {h60("'id'", 'key')} AS key64, j::INT AS instance, {h60('j', 'key')} AS h FROM v, range({r}) t(j)),
p AS (SELECT *, {level('h')} AS level FROM q),
c AS (SELECT {group}side, instance, level, min(key64) AS key64 FROM p GROUP BY ALL),
m AS (SELECT {group}side, instance, bit_or(1::BIGINT << level) AS bitmap FROM c GROUP BY ALL),
e AS (SELECT {group}side, sum({ZERO})::BIGINT AS sum_r, {est(f'sum({ZERO})', r)} AS estimate FROM m GROUP BY ALL)"""


EVENTS = cells("events", "event_id", "event_id::VARCHAR", "event_type = 'error'")
PADS = """list_aggregate(list_transform(range(0, 32), lambda i: printf('%02x', xor(('0x' || substr(k, (2 * i + 1)::INT, 2))::INT, {byte}))), 'string_agg', '') || repeat('{hex}', 32)"""


def hmac(sensor: str, message: str) -> str:
    """Scalar subquery-free HMAC: key from the seed, pads as hex."""
    inner = PADS.format(byte=0x36, hex="36")
    outer = PADS.format(byte=0x5C, hex="5c")
    key = f"sha256(concat('veragg:', {sensor}))"
    return f"sha256(unhex({outer.replace('k,', key + ',')}) || unhex(sha256(unhex({inner.replace('k,', key + ',')}) || encode({message}))))"


def signed(query_id: str, record: str) -> str:
    return hmac("sensor_id", f"concat_ws('|', '{query_id}', '1', sensor_id, {record})")


SAMPLED = f"""l AS (SELECT event_id, event_type, value, event_id::VARCHAR AS key, {h60("'s'", 'event_id')} AS h FROM events),
lv AS (SELECT *, {level('h')} AS level FROM l),
hist AS (SELECT level, count(*) AS n FROM lv GROUP BY level),
tail AS (SELECT level, n, sum(n) OVER (ORDER BY level DESC)::BIGINT AS at_least FROM hist),
cut AS (SELECT coalesce(max(CASE WHEN at_least > 440 THEN level END) + 1, 0)::INT AS cutoff FROM tail),
s AS (SELECT lv.*, cutoff FROM lv, cut WHERE level >= cutoff)"""

LINES = """n AS (SELECT o_orderkey AS sensor_id, count(l_orderkey)::BIGINT AS n FROM (SELECT DISTINCT o_orderkey FROM orders) LEFT JOIN lineitem ON l_orderkey = o_orderkey GROUP BY o_orderkey)"""


def rungs(theta: float) -> str:
    """From n(sensor_id, n): the ladder's rungs, its distinct polls and their gains."""
    b = 1 + theta
    return f"""top AS (SELECT greatest(1, max(n)) AS top FROM n),
w AS (SELECT k, pow({b}, k) AS w, ceil(pow({b}, k) - 1e-9)::BIGINT AS t FROM range(0, 400) r(k), top WHERE pow({b}, greatest(0, k - 1)) <= top * (1 + 1e-12) AND (k < 2 OR pow({b}, k - 1) <= top * (1 + 1e-12))),
lad AS (SELECT w.*, (w <= top * (1 + 1e-12)) AS inside FROM w, top),
polls AS (SELECT t, (row_number() OVER (ORDER BY t) - 1)::INT AS poll FROM (SELECT DISTINCT t FROM lad)),
gain AS (SELECT poll, sum(CASE WHEN inside THEN w - coalesce(prev, 0) ELSE 0 END) AS gain FROM (SELECT k, w, t, inside, lag(w) OVER (ORDER BY k) AS prev FROM lad) JOIN polls USING (t) GROUP BY poll)"""


def ladder_hats(theta: float, salt: str) -> str:
    key = f"concat_ws('|', '{salt}', poll, sensor_id)"
    return f"""reach AS (SELECT sensor_id, (SELECT count(*) FROM polls WHERE t <= n.n) AS reached FROM n),
said AS (SELECT sensor_id, poll, (poll < reached) AS side FROM reach, polls WHERE poll <= reached),
lh AS (SELECT poll, side, j AS instance, {h60('j', key)} AS h FROM said, range({R}) r(j)),
lm AS (SELECT poll, side, instance, bit_or(1::BIGINT << {level('h')}) AS bitmap FROM lh GROUP BY ALL),
ls AS (SELECT poll, side, sum({ZERO}) / {R}.0 AS mean FROM lm GROUP BY ALL),
le AS (SELECT poll, side, (pow(2.0, mean) - pow(2.0, -1.75 * mean)) / 0.77351 AS estimate FROM ls),
hat AS (SELECT poll, coalesce(max(CASE WHEN side THEN estimate END), 0.0) AS u_hat, coalesce(max(CASE WHEN NOT side THEN estimate END), 0.0) AS w_hat FROM le GROUP BY poll),
tot AS (SELECT coalesce(sum(u_hat * gain), 0.0) AS total_hat FROM hat JOIN gain USING (poll) WHERE poll < coalesce((SELECT min(poll) FROM hat WHERE u_hat = 0), 1000000))"""


def total_of(values: str, theta: float, salt: str) -> str:
    return f"(WITH n AS ({values}), {rungs(theta)}, {ladder_hats(theta, salt)} SELECT total_hat FROM tot)"


QUANTITIES = "SELECT l_suppkey AS sensor_id, sum(trunc(l_quantity)::BIGINT)::BIGINT AS n FROM lineitem GROUP BY l_suppkey"
COUNTS = "SELECT l_suppkey AS sensor_id, count(*)::BIGINT AS n FROM lineitem GROUP BY l_suppkey"


def user_counts(pred: str) -> str:
    return f"SELECT user_id AS sensor_id, count(CASE WHEN {pred} THEN 1 END)::BIGINT AS n FROM events GROUP BY user_id"


BITS, HASHES = 16_384, 4


def bit_rows(relation: str, key: str, side: str, bits: int = BITS) -> str:
    """b(side, bit, key64, key): one row for each value and hash."""
    return f"""SELECT ({side}) AS side, {h60("'id'", f'{key}::VARCHAR')} AS key64, {key} AS key, ({h60("concat('b', i)", f'{key}::VARCHAR')} % {bits})::INT AS bit FROM {relation}, range({HASHES}) r(i) WHERE {key} IS NOT NULL"""


GOOD = "coalesce(quality = 1, false)"


def join_size(left: str, left_key: str, right: str, right_key: str, bits: int, anti: bool = False) -> str:
    hit = "bool_and(present)" if not anti else "NOT bool_and(present)"
    return f"""WITH f AS (SELECT DISTINCT bit FROM ({bit_rows(right, right_key, 'true', bits)})),
g AS (SELECT key, (f.bit IS NOT NULL) AS present FROM ({bit_rows(f'(SELECT DISTINCT {left_key} FROM {left})', left_key, 'true', bits)}) x LEFT JOIN f USING (bit)),
v AS (SELECT key::VARCHAR AS key, {hit} AS side FROM g GROUP BY key),
m AS (SELECT side, j AS instance, bit_or(1::BIGINT << {level('h')}) AS bitmap FROM (SELECT side, j, {h60('j', 'key')} AS h FROM v, range({R}) t(j)) GROUP BY ALL),
e AS (SELECT side, {est(f'sum({ZERO})')} AS estimate FROM m GROUP BY side)
SELECT round(y_hat, 6) AS y_hat, round(w_hat, 6) AS w_hat, (SELECT count(*) FROM v WHERE side) AS filter_hits, (SELECT count(*) FROM v) AS population FROM (SELECT {side_pair()} FROM e)"""


LEAF = f"(({h60(chr(39) + 'leaf' + chr(39), 'event_id')} % 8) + 7)"
TREE = f"""{cells("(SELECT *, " + LEAF + " AS leaf FROM events)", "event_id", "event_id::VARCHAR", "event_type = 'error'", by="leaf, ", group="leaf, ")},
nodes AS (SELECT node, side, instance, bit_or(bitmap) AS bitmap FROM (SELECT unnest([leaf, (leaf - 1) // 2, ((leaf - 1) // 2 - 1) // 2, 0]) AS node, side, instance, bitmap FROM m) GROUP BY ALL)"""

ORACLES: dict[str, str] = {
    "poll_exact": "SELECT count(CASE WHEN v THEN 1 END) AS yes, count(CASE WHEN NOT v THEN 1 END) AS no, count(*) AS population FROM (SELECT user_id, max(coalesce(event_type = 'error', false)) AS v FROM events GROUP BY user_id)",
    "tuple_poll": "SELECT count(CASE WHEN l_returnflag = 'R' THEN 1 END) AS yes, count(*) AS tuples FROM lineitem",
    "poll_unary_bitmap": "SELECT count(DISTINCT CASE WHEN event_type = 'error' THEN event_id END) AS yes, count(DISTINCT CASE WHEN event_type = 'error' THEN NULL ELSE event_id END) AS no FROM events",
    "average_partial_state": "SELECT sum(c)::BIGINT AS sum, count(c) AS count, round(sum(c) / count(c), 6) AS average FROM (SELECT round(value * 100)::BIGINT AS c FROM events)",
    "backhaul_count": "SELECT count(*) AS shipped, 0::BIGINT AS rejected, count(CASE WHEN event_type = 'error' THEN 1 END) AS yes, count(CASE WHEN event_type = 'error' THEN NULL ELSE 1 END) AS no FROM events",
    "natural_polls": " UNION ALL ".join(
        "SELECT '{0}' AS relation, '{2}' AS pred, count(CASE WHEN {1} THEN 1 END) AS yes, count(*) AS tuples FROM {0}".format(t, p, p.replace("'", "''"))
        for t, p in (("events", "event_type = 'error'"), ("events", "value >= 34.77"), ("events", "value >= 18.11"), ("orders", "o_orderstatus = 'F'"), ("lineitem", "l_returnflag = 'R'"), ("documents", "lang = 'en'"), ("labels", "toxic = 1"), ("labels", "quality = 1"), ("conversations", "role = 'user'"))
    ),
    "fm_bitmaps": f"WITH {EVENTS} SELECT * FROM m",
    "fm_merge_union": f"WITH {EVENTS} SELECT * FROM m",
    "poll_redundant_paths": f"""WITH {cells("(SELECT * FROM events WHERE (" + h60("'t1'", "event_id") + " % 8) >= 4 OR (" + h60("'t2'", "event_id") + " % 8) < 4)", "event_id", "event_id::VARCHAR", "event_type = 'error'")} SELECT * FROM m""",
    "path_survival": f"SELECT (({h60(chr(39) + 't1' + chr(39), 'event_id')} % 8) >= 4 OR ({h60(chr(39) + 't2' + chr(39), 'event_id')} % 8) >= 4) AS survives, count(*) AS n FROM events GROUP BY 1",
    "fm_affine_bitmaps": f"""WITH {votes("events", "event_id", "event_id::VARCHAR", "event_type = 'error'")},
ab AS (SELECT * FROM (VALUES {", ".join(f"({j}, {affine_pair(j)[0]}::BIGINT, {affine_pair(j)[1]}::BIGINT)" for j in range(R))}) t(j, a, b)),
q AS (SELECT side, j::INT AS instance, (a * ({h60("'x'", 'key')} % 2147483647) + b) % 2147483647 AS h FROM v, ab)
SELECT side, instance, bit_or(1::BIGINT << {level('h', 30)}) AS bitmap FROM q GROUP BY ALL""",
    "fm_estimate": f"WITH {EVENTS} SELECT side, sum_r, round(estimate, 6) AS estimate FROM e",
    "fm_estimate_small_range": f"WITH {EVENTS} SELECT side, sum_r, round((pow(2.0, sum_r / {R}.0) - pow(2.0, -1.75 * sum_r / {R}.0)) / 0.77351, 6) AS estimate FROM e",
    "fm_estimate_level_fraction": f"""WITH {EVENTS}, f AS (SELECT side, level, count(*) / {R}.0 AS f FROM c GROUP BY ALL),
t AS (SELECT side, max(level) AS top, arg_max(f, level) AS top_f, min(CASE WHEN f <= 1.15 / 8 THEN level END) AS low, arg_min(CASE WHEN f <= 1.15 / 8 THEN f END, CASE WHEN f <= 1.15 / 8 THEN level END) AS low_f FROM f GROUP BY side),
u AS (SELECT side, coalesce(low, top) AS level, least(coalesce(low_f, top_f), {1 - 1 / (2 * R)}) AS f FROM t)
SELECT side, level, round(f, 6) AS f, round(ln(1 - f) / ln(1 - pow(2.0, -(level + 1))), 6) AS estimate FROM u""",
    "fm_bucketed": f"""WITH {votes("events", "event_id", "event_id::VARCHAR", "event_type = 'error'")},
q AS (SELECT side, {h60("'b'", 'key')} AS h FROM v), p AS (SELECT side, h % 256 AS instance, {level('(h >> 8)')} AS level FROM q),
m AS (SELECT side, instance, bit_or(1::BIGINT << level) AS bitmap FROM p GROUP BY ALL)
SELECT side, sum({ZERO})::BIGINT AS sum_r, round({est(f'sum({ZERO})', 256, 256.0)}, 6) AS estimate FROM m GROUP BY side""",
    "signed_fm_witnesses": f"WITH {EVENTS} SELECT DISTINCT c.side, c.instance, c.level, c.key64, sensor_id FROM c JOIN (SELECT DISTINCT key64, sensor_id FROM p) x USING (key64)",
    "signed_fm_signatures": f"""WITH {EVENTS}, x AS (SELECT DISTINCT key64, sensor_id, key FROM p)
SELECT side, instance, level, sensor_id, {signed('q1', "concat_ws('|', sensor_id, (SELECT event_type FROM events WHERE event_id = sensor_id))")} AS sig FROM c JOIN x USING (key64)""",
    "signed_fm_multi_record": f"""WITH {cells("(SELECT * FROM lineitem WHERE l_orderkey < 300)", "l_suppkey", "concat_ws('|', l_orderkey, l_linenumber, l_partkey, l_suppkey)", "l_returnflag = 'R'")},
x AS (SELECT DISTINCT key64, sensor_id, key FROM p), y AS (SELECT DISTINCT concat_ws('|', l_orderkey, l_linenumber, l_partkey, l_suppkey) AS key, l_returnflag FROM lineitem)
SELECT side, instance, level, sensor_id, {signed('q3', "key || '|' || l_returnflag")} AS sig FROM c JOIN x USING (key64) JOIN y USING (key)""",
    "witness_verify_clean": "SELECT 'x' AS reason, 0::BIGINT AS n WHERE false",
    "witness_verify_forged": f"""WITH {EVENTS}, k AS (SELECT instance, count(*) AS n FROM c WHERE instance < 6 GROUP BY instance)
SELECT CASE instance WHEN 0 THEN 'bad_signature' WHEN 1 THEN 'wrong_level' WHEN 2 THEN 'wrong_side' WHEN 3 THEN 'unknown_sensor' ELSE 'wrong_query' END AS reason, n FROM k WHERE instance < 5
UNION ALL SELECT 'missing_witness', sum(n)::BIGINT FROM k""",
    "witness_verify_injected": f"WITH {EVENTS} SELECT true AS side, 'missing_witness' AS reason, ({R} * 20 - count(*))::BIGINT AS n FROM c WHERE side AND level < 20",
    "poll_verified": f"""WITH {EVENTS}, y AS (SELECT {side_pair()} FROM e), n AS (SELECT count(DISTINCT event_id)::DOUBLE AS population FROM events)
SELECT round(y_hat, 6) AS y_hat, round(w_hat, 6) AS w_hat, population, 0.0::DOUBLE AS rejected, true AS inflation_ok, y_hat + w_hat >= (1 - 0.3) * population AS deflation_ok, round(y_hat / 1.3, 6) AS low, round(population - w_hat / 1.3, 6) AS high FROM y, n""",
    "poll_verified_by_group": f"""WITH {cells("orders", "o_orderkey", "o_orderkey::VARCHAR", "o_orderstatus = 'F'", by="o_orderpriority, ", group="o_orderpriority, ")},
y AS (SELECT {side_pair('o_orderpriority, ')} FROM e GROUP BY o_orderpriority), n AS (SELECT o_orderpriority, count(*) AS population FROM orders GROUP BY 1)
SELECT o_orderpriority, round(y_hat, 6) AS y_hat, round(w_hat, 6) AS w_hat, population, y_hat + w_hat >= 0.7 * population AS deflation_ok FROM y JOIN n USING (o_orderpriority)""",
    "poll_fused": " UNION ALL ".join(
        f"SELECT 'f{i}' AS query_id, round(y_hat, 6) AS y_hat, round(w_hat, 6) AS w_hat FROM (WITH {cells('events', 'event_id', 'event_id::VARCHAR', p)} SELECT {side_pair()} FROM e)" for i, p in enumerate(("event_type = 'error'", "value >= 34.77", "value >= 18.11"))
    ),
    "poll_cube": f"""WITH {votes("documents", "doc_id", "doc_id::VARCHAR", "source = 'src0'", "lang, source, ")},
q AS (SELECT v.*, j AS instance, {h60('j', 'key')} AS h FROM v, range({R}) t(j)),
m AS (SELECT lang, source, grouping(lang) = 0 AS has_lang, grouping(source) = 0 AS has_source, side, instance, bit_or(1::BIGINT << {level('h')}) AS bitmap FROM q GROUP BY GROUPING SETS ((lang, source, side, instance), (lang, side, instance), (source, side, instance), (side, instance))),
e AS (SELECT lang, source, has_lang, has_source, side, {est(f'sum({ZERO})')} AS estimate FROM m GROUP BY ALL)
SELECT lang, source, has_lang, has_source, round(coalesce(max(CASE WHEN side THEN estimate END), 0.0), 6) AS y_hat, round(coalesce(max(CASE WHEN NOT side THEN estimate END), 0.0), 6) AS w_hat FROM e GROUP BY ALL""",
    "poll_rollup": f"""WITH {votes("orders", "o_orderkey", "o_orderkey::VARCHAR", "o_orderstatus = 'F'", "o_orderpriority, o_orderstatus, ")},
q AS (SELECT v.*, j AS instance, {h60('j', 'key')} AS h FROM v, range({R}) t(j)),
m AS (SELECT o_orderpriority, o_orderstatus, grouping(o_orderpriority) = 0 AS has_o_orderpriority, grouping(o_orderstatus) = 0 AS has_o_orderstatus, side, instance, bit_or(1::BIGINT << {level('h')}) AS bitmap FROM q GROUP BY GROUPING SETS ((o_orderpriority, o_orderstatus, side, instance), (o_orderpriority, side, instance), (side, instance))),
e AS (SELECT o_orderpriority, o_orderstatus, has_o_orderpriority, has_o_orderstatus, side, {est(f'sum({ZERO})')} AS estimate FROM m GROUP BY ALL)
SELECT o_orderpriority, o_orderstatus, has_o_orderpriority, has_o_orderstatus, round(coalesce(max(CASE WHEN side THEN estimate END), 0.0), 6) AS y_hat, round(coalesce(max(CASE WHEN NOT side THEN estimate END), 0.0), 6) AS w_hat FROM e GROUP BY ALL""",
    "poll_bounds": "SELECT y, n, round(y - 0.15 * (2 * n - y), 6) AS low, round(y * 1.15, 6) AS high, round(0.15 * (2 * n / y - 1), 6) AS relative FROM (SELECT count(CASE WHEN event_type = 'error' THEN 1 END)::DOUBLE AS y, count(*)::DOUBLE AS n FROM events)",
    "poll_direct_fallback": "SELECT count(DISTINCT event_id)::DOUBLE AS yes, true AS exact FROM events WHERE event_type = 'error' AND value > 114",
    "level_histogram": f"WITH {SAMPLED} SELECT level, n, at_least FROM tail",
    "level_sample_cutoff": f"WITH {SAMPLED} SELECT cutoff FROM cut",
    "level_sample_items": f"WITH {SAMPLED} SELECT event_id, level FROM s",
    "level_sample_one_pass": f"WITH {SAMPLED} SELECT event_id, level FROM s",
    "level_sample_merged": f"WITH {SAMPLED} SELECT event_id, level FROM s",
    "level_sample_signed": f"WITH {SAMPLED} SELECT event_id AS sensor_id, level, {signed('q1', 'event_type').replace('sensor_id', 'event_id').replace(', event_type)', ', event_id, event_type)')} AS sig FROM s",
    "level_sample_checks": f"WITH {SAMPLED} SELECT max(cutoff)::INT AS cutoff, count(*) AS size, count(*) >= 180 AS size_ok, pow(2.0, max(cutoff)) * count(*) >= (1 - 0.1 * sqrt(0.2)) * (SELECT count(*) FROM events) AS population_ok FROM s",
    "sample_tuples": f"""WITH l AS (SELECT l_returnflag, {h60("'s'", "concat_ws('|', l_orderkey, l_linenumber, l_partkey, l_suppkey)")} AS h FROM lineitem),
lv AS (SELECT *, {level('h')} AS level FROM l), tail AS (SELECT level, sum(count(*)) OVER (ORDER BY level DESC) AS at_least FROM lv GROUP BY level),
cut AS (SELECT coalesce(max(CASE WHEN at_least > 440 THEN level END) + 1, 0) AS cutoff FROM tail)
SELECT round(count(CASE WHEN l_returnflag = 'R' THEN 1 END) * pow(2.0, max(cutoff)), 6) AS yes, count(*) AS size FROM lv, cut WHERE level >= cutoff""",
    "sample_poll": f"WITH {SAMPLED} SELECT round(count(CASE WHEN event_type = 'error' THEN 1 END) * pow(2.0, max(cutoff)), 6) AS yes, count(*) AS size FROM s",
    "sample_quantiles": f"WITH {SAMPLED} SELECT p::DOUBLE AS prob, quantile_disc AS value FROM (SELECT unnest([0.1, 0.25, 0.5, 0.75, 0.9]) AS p, unnest(quantile_disc(value, [0.1, 0.25, 0.5, 0.75, 0.9])) AS quantile_disc FROM s)",
    "sample_quantile_rank_error": f"WITH {SAMPLED}, a AS (SELECT unnest([0.25, 0.5, 0.75])::DOUBLE AS prob, unnest(quantile_disc(value, [0.25, 0.5, 0.75])) AS value FROM s) SELECT prob, a.value, round(abs((SELECT count(*) FROM events WHERE events.value <= a.value) / (SELECT count(*) FROM events)::DOUBLE - prob), 6) AS rank_error FROM a",
    "sample_heavy_hitters": f"WITH {SAMPLED} SELECT event_type AS value, count(*) * pow(2.0, max(cutoff)) AS estimate FROM s GROUP BY event_type HAVING count(*) * pow(2.0, max(cutoff)) >= 0.1 * (SELECT count(*) FROM events)",
    "sample_groupby": f"WITH {SAMPLED} SELECT event_type, round(count(*) * pow(2.0, max(cutoff)), 6) AS n, round(sum(round(value * 100)::BIGINT) * pow(2.0, max(cutoff)), 6) AS total, round(avg(round(value * 100)::BIGINT), 6) AS mean FROM s GROUP BY event_type",
    "reservoir_hash_twin": f"SELECT event_id, {h60(chr(39) + 'r' + chr(39), 'event_id')} AS draw FROM events ORDER BY draw LIMIT 200",
    "attack_raise_cutoff": f"WITH {SAMPLED} SELECT (max(cutoff) + 2)::INT AS cutoff, count(*) AS size, count(*) >= 180 AS size_ok FROM s WHERE level >= cutoff + 2",
    "attack_drop_items": f"WITH {SAMPLED} SELECT count(*) AS size, pow(2.0, max(cutoff)) * count(*) >= (1 - 0.1 * sqrt(0.2)) * (SELECT count(*) FROM events) AS population_ok FROM s WHERE {h60(chr(39) + 'drop' + chr(39), h60(chr(39) + 'id' + chr(39), 'key'))} >= {1 << 59}",
    "rung_exact": f"WITH {LINES}, {rungs(0.5)} SELECT k::INT AS rung, t AS threshold, (SELECT count(*) FROM n WHERE n.n >= t) AS u FROM lad",
    "rung_quantised_total": f"WITH {LINES}, {rungs(0.5)}, q AS (SELECT (SELECT max(w) FROM lad WHERE t <= n.n AND inside) AS v FROM n WHERE n.n >= 1) SELECT round(sum(v), 3) AS quantised FROM q",
    "rung_estimates": f"WITH {LINES}, {rungs(0.5)}, {ladder_hats(0.5, '')} SELECT poll, t AS threshold, round(u_hat, 6) AS u_hat, round(w_hat, 6) AS w_hat FROM hat JOIN polls USING (poll)",
    "rung_checks": f"""WITH {LINES}, {rungs(0.5)}, {ladder_hats(0.5, '')}, g AS (SELECT poll, t, u_hat, w_hat, coalesce(lag(u_hat) OVER (ORDER BY poll), (SELECT count(*) FROM n)::DOUBLE) AS prev_hat FROM hat JOIN polls USING (poll))
SELECT poll, t AS threshold, round(u_hat, 6) AS u_hat, round(w_hat, 6) AS w_hat, round(prev_hat, 6) AS prev_hat, u_hat + w_hat >= 0.5 * prev_hat AS ok FROM g""",
    "rung_total": f"WITH {LINES}, {rungs(0.5)}, {ladder_hats(0.5, '')} SELECT round(total_hat, 3) AS total_hat FROM tot",
    "sum_verified": f"SELECT round({total_of(QUANTITIES, 0.5, 'sum')}, 3) AS total_hat",
    "avg_verified": f"SELECT round({total_of(QUANTITIES, 0.5, 'sum')} / {total_of(COUNTS, 0.5, 'count')}, 6) AS average_hat",
    "tuple_poll_verified": f"""SELECT round(a, 3) AS all_hat, round(y, 3) AS yes_hat, round(w, 3) AS no_hat, y + w >= 0.5 * a / 1.5 AS ok FROM
(SELECT {total_of(user_counts('true'), 0.5, 'all')} AS a, {total_of(user_counts("event_type = 'error'"), 0.5, 'yes')} AS y, {total_of(user_counts("NOT coalesce(event_type = 'error', false)"), 0.5, 'no')} AS w)""",
    "sum_signed_parts": "SELECT 'plus' AS part, sum(greatest(round(c_acctbal)::BIGINT, 0))::BIGINT AS total FROM customer UNION ALL SELECT 'minus', sum(greatest(-round(c_acctbal)::BIGINT, 0))::BIGINT FROM customer",
    "bloom_bits": f"SELECT side, bit, min(key64) AS key64 FROM ({bit_rows('labels', 'doc_id', GOOD)}) GROUP BY ALL",
    "bloom_witnesses": f"WITH b AS (SELECT side, bit, min(key64) AS key64 FROM ({bit_rows('labels', 'doc_id', GOOD)}) GROUP BY ALL), x AS (SELECT DISTINCT doc_id AS sensor_id, {h60(chr(39) + 'id' + chr(39), 'doc_id')} AS key64 FROM labels) SELECT side, bit, sensor_id, {signed('q6', 'sensor_id')} AS sig FROM b JOIN x USING (key64)",
    "bloom_verify": f"WITH b AS (SELECT DISTINCT side, bit FROM ({bit_rows('labels', 'doc_id', GOOD)}) WHERE bit % 10 = 0) SELECT 'bad_signature' AS reason, count(*) AS n FROM b UNION ALL SELECT 'missing_witness', count(*) FROM b",
    "bloom_membership_check": f"""WITH b AS (SELECT * FROM ({bit_rows('labels', 'doc_id', GOOD)})), f AS (SELECT DISTINCT side, bit FROM b WHERE NOT (side AND bit % 5 = 0)),
g AS (SELECT b.key, bool_and(y.bit IS NOT NULL) AS in_yes, bool_and(z.bit IS NOT NULL) AS in_no FROM b LEFT JOIN (SELECT bit FROM f WHERE side) y ON b.bit = y.bit LEFT JOIN (SELECT bit FROM f WHERE NOT side) z ON b.bit = z.bit GROUP BY b.key)
SELECT key AS doc_id FROM g WHERE NOT in_yes AND NOT in_no""",
    "bloom_measured_fpr": f"""WITH f AS (SELECT DISTINCT bit FROM ({bit_rows('labels', 'doc_id', 'true', 4096)})),
g AS (SELECT key, bool_and(f.bit IS NOT NULL) AS hit FROM ({bit_rows('(SELECT range AS doc_id FROM range(10000000, 10002000))', 'doc_id', 'true', 4096)}) x LEFT JOIN f USING (bit) GROUP BY key) SELECT round(avg(hit::INT), 6) AS rate FROM g""",
    "intersection_size": join_size("orders", "o_custkey", "events", "user_id", BITS),
    "semijoin_size": join_size("orders", "o_orderkey", "(SELECT * FROM lineitem WHERE l_returnflag = 'R')", "l_orderkey", 262_144),
    "antijoin_size": join_size("orders", "o_orderkey", "lineitem", "l_orderkey", 262_144, True),
    "corpus_lines_in_benchmark": join_size(
        "(SELECT md5(line) AS k FROM (SELECT unnest(string_split(text, chr(10))) AS line FROM documents) WHERE length(line) > 40)", "k", "(SELECT md5(line) AS k FROM (SELECT unnest(string_split(text, chr(10))) AS line FROM benchmark) WHERE length(line) > 40)", "k", BITS
    ),
    "join_sizes_exact": "SELECT count(CASE WHEN hit THEN 1 END) AS semi, count(CASE WHEN NOT hit THEN 1 END) AS anti FROM (SELECT DISTINCT o_orderkey, o_orderkey IN (SELECT l_orderkey FROM lineitem) AS hit FROM orders)",
    "topology_root": f"WITH {EVENTS} SELECT * FROM m",
    "topology_dag_root": f"WITH {EVENTS} SELECT * FROM m",
    "coverage_distribution": "WITH RECURSIVE t AS (SELECT range AS node, range AS above FROM range(127) UNION ALL SELECT node, (above - 1) // 2 FROM t WHERE above > 0) SELECT round(c / 127.0, 9) AS coverage, count(*) AS aggregators FROM (SELECT above, count(*) AS c FROM t GROUP BY above) GROUP BY c",
    "trace_deflation": f"WITH {TREE} SELECT 3::BIGINT AS node, sum(bit_count(bitmap & ~7::BIGINT))::BIGINT AS bits FROM nodes WHERE node = 3 AND side",
    "trace_inflation": f"WITH {TREE} SELECT 5::BIGINT AS node, sum(bit_count(16777215::BIGINT & ~bitmap))::BIGINT AS bits FROM nodes WHERE node = 5 AND side",
    "attack_drop_psr": f"WITH {cells('(SELECT * FROM events WHERE ' + LEAF + ' > 10)', 'event_id', 'event_id::VARCHAR', 'event_type = ' + chr(39) + 'error' + chr(39))} SELECT side, sum_r, round(estimate, 6) AS estimate FROM e",
    "attack_clear_bits": f"WITH {EVENTS}, k AS (SELECT side, instance, bit_or(1::BIGINT << level) AS bitmap FROM c WHERE NOT (side AND level >= 5) GROUP BY ALL) SELECT side, sum({ZERO})::BIGINT AS sum_r, round({est(f'sum({ZERO})')}, 6) AS estimate FROM k GROUP BY side",
    "attack_inject_unverified": f"WITH {EVENTS}, k AS (SELECT side, instance, CASE WHEN side THEN bitmap | {(1 << 30) - 1} ELSE bitmap END AS bitmap FROM m) SELECT side, sum({ZERO})::BIGINT AS sum_r, round({est(f'sum({ZERO})')}, 6) AS estimate FROM k GROUP BY side",
    "unverified_sum_attack": f"SELECT count(*) AS honest, sum(CASE WHEN {LEAF} = 7 THEN 10 ELSE 1 END)::BIGINT AS reported FROM events",
    "spot_check": "SELECT * FROM (VALUES (1::BIGINT, true), (3::BIGINT, false), (5::BIGINT, true)) t(part, honest)",
    "message_budget": "SELECT population, round(256 * l, 6) AS one_side, 256.0::DOUBLE * ceil(l) AS one_side_ceil, round(512 * l, 6) AS both_sides, round(population / (256 * l), 6) AS ratio FROM (SELECT population, log2(population) AS l FROM (SELECT pow(10, d)::BIGINT AS population FROM range(2, 8) r(d)))",
    "message_break_even": "SELECT 2950.9::DOUBLE AS smooth, (SELECT min(n) FROM range(2, 5000) r(n) WHERE 256 * ceil(log2(n)) < n)::DOUBLE AS ceiled",
    "witness_volume": f"WITH {EVENTS} SELECT side, count(*) AS witnesses FROM c GROUP BY side",
    "population_timeline": """WITH u AS (SELECT min(ts)::DATE AS a, max(ts)::DATE + 1 AS b FROM events GROUP BY user_id), g AS (SELECT a AS ts, 1 AS change FROM u UNION ALL SELECT b, -1 FROM u)
SELECT (ts - DATE '1970-01-01')::INT AS day, sum(change)::BIGINT AS change, sum(sum(change)) OVER (ORDER BY ts)::BIGINT AS population FROM g GROUP BY ts""",
    "robust_mean": "WITH q AS (SELECT quantile_cont(value, 0.1) AS a, quantile_cont(value, 0.9) AS b, quantile_cont(value, 0.5) AS m FROM events) SELECT round(avg(value), 4) AS mean, round(avg(CASE WHEN value BETWEEN a AND b THEN value END), 4) AS trimmed, round(max(m), 4) AS median, round(avg(greatest(a, least(b, value))), 4) AS winsorised FROM events, q",
    "poll_windowed_hourly": f"WITH {cells('(SELECT *, date_trunc(' + chr(39) + 'hour' + chr(39) + ', ts) AS w FROM events)', 'event_id', 'event_id::VARCHAR', 'event_type = ' + chr(39) + 'error' + chr(39), by='w, ', group='w, ')} SELECT epoch_us(w) AS start_us, round(coalesce(max(CASE WHEN side THEN estimate END), 0.0), 6) AS y_hat, round(coalesce(max(CASE WHEN NOT side THEN estimate END), 0.0), 6) AS w_hat FROM e GROUP BY w",
    "poll_sliding": f"WITH {cells('(SELECT event_id, event_type, (epoch_us(ts) // 43200000000 - o) * 43200000000 AS w FROM events, (VALUES (0), (1)) t(o))', 'event_id', 'event_id::VARCHAR', 'event_type = ' + chr(39) + 'error' + chr(39), by='w, ', group='w, ')} SELECT w AS start_us, round(coalesce(max(CASE WHEN side THEN estimate END), 0.0), 6) AS y_hat, round(coalesce(max(CASE WHEN NOT side THEN estimate END), 0.0), 6) AS w_hat FROM e GROUP BY w",
    "poll_session": """WITH a AS (SELECT user_id, ts, coalesce(event_type = 'error', false) AS side, CASE WHEN ts >= lag(ts) OVER (PARTITION BY user_id ORDER BY ts) + INTERVAL 6 HOURS OR lag(ts) OVER (PARTITION BY user_id ORDER BY ts) IS NULL THEN 1 ELSE 0 END AS fresh FROM events),
b AS (SELECT *, sum(fresh) OVER (PARTITION BY user_id ORDER BY ts ROWS UNBOUNDED PRECEDING) AS s FROM a)
SELECT user_id AS sensor_id, epoch_us(min(ts)) AS start_us, count(CASE WHEN side THEN 1 END) AS yes, count(CASE WHEN NOT side THEN 1 END) AS no FROM b GROUP BY user_id, s""",
    "pages_with_tables": "SELECT count(CASE WHEN regexp_matches(html, '<table|<nav') THEN 1 END) AS yes, count(*) AS tuples FROM pages",
    "exact_cardinality_poll": f"""WITH {cells("(SELECT event_id, row_number() OVER (ORDER BY md5(event_id::VARCHAR)) AS r, count(*) OVER () AS n FROM events)", "event_id", "event_id::VARCHAR", "r <= n // 5")} SELECT side, sum_r, round(estimate, 6) AS estimate FROM e""",
    "sample_documents": f"""WITH l AS (SELECT doc_id, lang, source, {h60("'s'", 'doc_id')} AS h FROM documents), lv AS (SELECT *, {level('h')} AS level FROM l), tail AS (SELECT level, sum(count(*)) OVER (ORDER BY level DESC) AS at_least FROM lv GROUP BY level),
cut AS (SELECT coalesce(max(CASE WHEN at_least > 220 THEN level END) + 1, 0) AS cutoff FROM tail) SELECT doc_id, lang, source, level FROM lv, cut WHERE level >= cutoff""",
    "sample_embeddings": f"""WITH l AS (SELECT vec_id, label, {h60("'s'", 'vec_id')} AS h FROM embeddings), lv AS (SELECT *, {level('h')} AS level FROM l), tail AS (SELECT level, sum(count(*)) OVER (ORDER BY level DESC) AS at_least FROM lv GROUP BY level),
cut AS (SELECT coalesce(max(CASE WHEN at_least > 220 THEN level END) + 1, 0) AS cutoff FROM tail) SELECT vec_id, label, level FROM lv, cut WHERE level >= cutoff""",
}


# Verified forms -------------------------------------------------------------------------------------------------------


def decided(eps: float = 0.3) -> str:
    """The checks and the interval, from y_hat, w_hat and population, where nothing is rejected."""
    return f"population, 0::BIGINT AS rejected, true AS inflation_ok, y_hat + w_hat >= (1 - {eps}) * population AS deflation_ok, round(y_hat / (1 + {eps}), 6) AS low, round(population - w_hat / (1 + {eps}), 6) AS high, round(y_hat, 6) AS y_hat, round(w_hat, 6) AS w_hat"


def ladder_row(values: str, theta: float, salt: str, eps: float = 0.5) -> str:
    """total_hat, ok of one ladder over values(sensor_id, n); checks as for a signed ladder that nobody touched."""
    return f"""(WITH n AS ({values}), {rungs(theta)}, {ladder_hats(theta, salt)},
g AS (SELECT poll, coalesce(u_hat, 0.0) AS u, coalesce(w_hat, 0.0) AS w FROM polls LEFT JOIN hat USING (poll)),
k AS (SELECT u + w >= (1 - {eps}) * coalesce(lag(u) OVER (ORDER BY poll), (SELECT count(*) FROM n)::DOUBLE) AS ok FROM g)
SELECT (SELECT total_hat FROM tot) AS total_hat, (SELECT bool_and(ok) FROM k) AS ok)"""


def total_row(values: str, salt: str, theta: float = 0.5, eps: float = 0.5) -> str:
    return f"SELECT round(total_hat, 3) AS total_hat, 0::BIGINT AS rejected, ok, round(total_hat / ({1 + eps} * {1 + theta}), 3) AS low, NULL::DOUBLE AS high FROM {ladder_row(values, theta, salt, eps)}"


def sized_join(left: str, left_key: str, right: str, right_key: str, anti: bool = False, pred: str = "true", rate: str = "0.0001") -> str:
    """A filter that is made for the number of right's keys, and the poll over left through it."""
    places = lambda rows: f"SELECT key, ({h60(chr(39) + 'b' + chr(39) + ' || i', 'key::VARCHAR')} % bits) AS bit FROM (SELECT key, bits, unnest(range(hashes)) AS i FROM {rows}, pr)"
    hit = "NOT bool_and(present)" if anti else "bool_and(present)"
    return f"""WITH sd AS (SELECT {right_key} AS key, bool_or(coalesce({pred}, false)) AS side FROM {right} WHERE {right_key} IS NOT NULL GROUP BY 1),
pr AS (SELECT bits, greatest(1, round(bits / greatest(1, n) * ln(2)))::INT AS hashes FROM (SELECT n, greatest(64, ceil(-n * ln({rate}) / pow(ln(2), 2) / 64) * 64)::BIGINT AS bits FROM (SELECT count(*) AS n FROM sd))),
f AS (SELECT DISTINCT bit FROM ({places('(SELECT key FROM sd WHERE side)')})),
g AS (SELECT key, (f.bit IS NOT NULL) AS present FROM ({places(f'(SELECT DISTINCT {left_key} AS key FROM {left} WHERE {left_key} IS NOT NULL)')}) x LEFT JOIN f USING (bit)),
v AS (SELECT key::VARCHAR AS key, {hit} AS side FROM g GROUP BY key),
m AS (SELECT side, j AS instance, bit_or(1::BIGINT << {level('h')}) AS bitmap FROM (SELECT side, j, {h60('j', 'key')} AS h FROM v, range({R}) t(j)) GROUP BY ALL),
e AS (SELECT side, {est(f'sum({ZERO})')} AS estimate FROM m GROUP BY side),
y AS (SELECT {side_pair()}, (SELECT count(*) FROM v)::DOUBLE AS population FROM e)
SELECT {decided().replace('0::BIGINT AS rejected', '0.0::DOUBLE AS rejected')}, (SELECT count(*) FROM v WHERE side) AS filter_hits, 0::BIGINT AS filter_rejected, 0::BIGINT AS filter_lost, y_hat + w_hat >= (1 - 0.3) * population AS ok FROM y"""


def sampled(relation: str, key: str, columns: str, k: int = 200) -> str:
    """s(columns, level, cutoff) of a level sample of a relation."""
    return f"""l AS (SELECT {columns}, {h60("'s'", key)} AS h FROM {relation}), lv AS (SELECT *, {level('h')} AS level FROM l),
tail AS (SELECT level, sum(count(*)) OVER (ORDER BY level DESC) AS at_least FROM lv GROUP BY level),
cut AS (SELECT coalesce(max(CASE WHEN at_least > {2 * k * 11 // 10} THEN level END) + 1, 0)::INT AS cutoff FROM tail),
s AS (SELECT lv.*, cutoff FROM lv, cut WHERE level >= cutoff)"""


def fallback(relation: str, sensor: str, pred: str, threshold: float = 0.7, r: int = 64) -> str:
    return f"""WITH {cells(relation, sensor, f'{sensor}::VARCHAR', pred, r)}, y AS (SELECT {side_pair()} FROM e), n AS (SELECT count(DISTINCT {sensor})::DOUBLE AS n FROM {relation})
SELECT CASE WHEN w_hat < {threshold} * n THEN y_hat ELSE (SELECT count(DISTINCT {sensor})::DOUBLE FROM {relation} WHERE {pred}) END AS yes, 0::BIGINT AS rejected, w_hat >= {threshold} * n AS exact FROM y, n"""


def _windowed(start: str, rows: str) -> str:
    return f"""WITH {cells(rows, 'event_id', 'event_id::VARCHAR', "event_type = 'error'", by='w, ', group='w, ')}, y AS (SELECT w, {side_pair()} FROM e GROUP BY w),
n AS (SELECT w, count(DISTINCT event_id) AS population FROM {rows} GROUP BY w)
SELECT {start} AS start_us, {decided()} FROM y JOIN n USING (w)"""


def _sets(relation: str, sensor: str, pred: str, by: tuple[str, str], kind: str) -> str:
    a, b = by
    groups = [(a, b), (a,), (b,), ()] if kind == "cube" else [(a, b), (a,), ()]
    sides = ", ".join("(" + ", ".join([*g, "side", "instance"]) + ")" for g in groups)
    plain = ", ".join("(" + ", ".join(g) + ")" for g in groups)
    return f"""WITH {votes(relation, sensor, f'{sensor}::VARCHAR', pred, f'{a}, {b}, ')},
q AS (SELECT v.*, j AS instance, {h60('j', 'key')} AS h FROM v, range({R}) t(j)),
m AS (SELECT {a}, {b}, grouping({a}) = 0 AS has_{a}, grouping({b}) = 0 AS has_{b}, side, instance, bit_or(1::BIGINT << {level('h')}) AS bitmap FROM q GROUP BY GROUPING SETS ({sides})),
e AS (SELECT {a}, {b}, has_{a}, has_{b}, side, {est(f'sum({ZERO})')} AS estimate FROM m GROUP BY ALL),
y AS (SELECT {a}, {b}, has_{a}, has_{b}, {side_pair()} FROM e GROUP BY ALL),
n AS (SELECT {a} AS a, {b} AS b, grouping({a}) = 0 AS ha, grouping({b}) = 0 AS hb, count(DISTINCT {sensor}) AS population FROM {relation} GROUP BY GROUPING SETS ({plain}))
SELECT {a}, {b}, has_{a}, has_{b}, {decided()} FROM y JOIN n ON {a} IS NOT DISTINCT FROM a AND {b} IS NOT DISTINCT FROM b AND has_{a} = ha AND has_{b} = hb"""


RECORDS = "concat_ws('|', l_orderkey, l_linenumber, l_partkey, l_suppkey)"
USER_CENTS = "SELECT user_id AS sensor_id, sum(round(value * 100)::BIGINT)::BIGINT AS n FROM events GROUP BY user_id"
BALANCES = "SELECT c_nationkey AS sensor_id, sum(greatest({}round(c_acctbal)::BIGINT, 0))::BIGINT AS n FROM customer GROUP BY c_nationkey"
FILTERED = f"b AS (SELECT DISTINCT side, bit FROM ({bit_rows('labels', 'doc_id', GOOD)}))"
LINE_CELLS = f"""{LINES}, {rungs(0.5)}, {ladder_hats(0.5, 'count')}, rc AS (SELECT DISTINCT poll, side, instance, {level('h')} AS level FROM lh)"""
FRACTION = """f{r} AS (SELECT side, level, count(*) / {r}.0 AS f FROM c{r} GROUP BY ALL),
t{r} AS (SELECT side, max(level) AS top, arg_max(f, level) AS top_f, min(CASE WHEN f <= 1.15 / 8 THEN level END) AS low, arg_min(CASE WHEN f <= 1.15 / 8 THEN f END, CASE WHEN f <= 1.15 / 8 THEN level END) AS low_f FROM f{r} GROUP BY side),
u{r} AS (SELECT side, coalesce(low, top) AS level, least(coalesce(low_f, top_f), 1 - 1 / (2.0 * {r})) AS f FROM t{r})"""


def _comparison() -> str:
    parts, ctes = [], [votes("events", "event_id", "event_id::VARCHAR", "event_type = 'error'"), "x AS (SELECT side, count(*) AS exact FROM v GROUP BY side)", f"q AS (SELECT side, j AS instance, {level(h60('j', 'key'))} AS level FROM v, range(256) t(j))"]
    for r in (16, 64, 256):
        ctes += [f"c{r} AS (SELECT DISTINCT side, instance, level FROM q WHERE instance < {r})", f"e{r} AS (SELECT side, sum({ZERO}) / {r}.0 AS mean FROM (SELECT side, instance, bit_or(1::BIGINT << level) AS bitmap FROM c{r} GROUP BY ALL) GROUP BY side)", FRACTION.replace("{r}", str(r))]
        for name, value, rows in (("lowest_zero", "pow(2.0, mean) / 0.77351", f"e{r}"), ("small_range", "(pow(2.0, mean) - pow(2.0, -1.75 * mean)) / 0.77351", f"e{r}"), ("level_fraction", "ln(1 - f) / ln(1 - pow(2.0, -(level + 1)))", f"u{r}")):
            parts.append(f"SELECT {r}::INT AS instances, '{name}' AS estimator, side, round(abs({value} - exact) / exact, 6) AS relative_error FROM {rows} JOIN x USING (side)")
    return "WITH " + ", ".join(ctes) + " " + " UNION ALL ".join(parts)


def _bias(fanout: int, nodes: int) -> str:
    return f"""(WITH RECURSIVE t AS (SELECT range AS node, range AS above FROM range({nodes}) UNION ALL SELECT node, (above - 1) // {fanout} FROM t WHERE above > 0),
c AS (SELECT above, count(*) / {nodes}.0::DOUBLE AS coverage FROM t GROUP BY above)
SELECT round(avg(coverage) * (SELECT count(CASE WHEN event_type = 'error' THEN 1 END) / count(*) FROM events), 9) AS expected_bias, {fanout}::INT AS fanout FROM c)"""


def _thetas() -> str:
    out = []
    for name, sensor in (("lineitem", "l_suppkey"), ("events", "user_id")):
        values = f"SELECT {sensor} AS sensor_id, count(*)::BIGINT AS n FROM {name} GROUP BY {sensor}"
        for theta in (0.1, 0.25, 0.5, 1.0):
            quantised = f"(WITH n AS ({values}), {rungs(theta)} SELECT sum(v) FROM (SELECT (SELECT max(w) FROM lad WHERE t <= n.n AND inside) AS v FROM n WHERE n.n >= 1))"
            out.append(f"SELECT '{name}' AS relation, {theta}::DOUBLE AS theta, (SELECT count(*) FROM {name}) AS exact, round({quantised}, 3) AS quantised, round(total_hat, 3) AS total_hat, 0::BIGINT AS rejected, ok FROM {ladder_row(values, theta, 'count')}")
    return " UNION ALL ".join(out)


ORACLES |= {
    "signed_fm_multi_record": f"""WITH {cells("lineitem", "l_suppkey", RECORDS, "l_returnflag = 'R'")},
x AS (SELECT DISTINCT key64, sensor_id, key FROM p WHERE key64 IN (SELECT key64 FROM c)), y AS (SELECT DISTINCT {RECORDS} AS key, l_returnflag FROM lineitem)
SELECT side, instance, level, sensor_id, {signed('q3', "key || '|' || l_returnflag")} AS sig FROM c JOIN x USING (key64) JOIN y USING (key)""",
    "poll_by_group_estimates": f"""WITH {cells("orders", "o_orderkey", "o_orderkey::VARCHAR", "o_orderstatus = 'F'", by="o_orderpriority, ", group="o_orderpriority, ")}
SELECT o_orderpriority, round(coalesce(max(CASE WHEN side THEN estimate END), 0.0), 6) AS y_hat, round(coalesce(max(CASE WHEN NOT side THEN estimate END), 0.0), 6) AS w_hat FROM e GROUP BY o_orderpriority""",
    "poll_verified_by_group": f"""WITH {cells("orders", "o_orderkey", "o_orderkey::VARCHAR", "o_orderstatus = 'F'", by="o_orderpriority, ", group="o_orderpriority, ")},
y AS (SELECT {side_pair('o_orderpriority, ')} FROM e GROUP BY o_orderpriority), n AS (SELECT o_orderpriority, count(DISTINCT o_orderkey) AS population FROM orders GROUP BY 1)
SELECT o_orderpriority, {decided()} FROM y JOIN n USING (o_orderpriority)""",
    "poll_fused": " UNION ALL ".join(
        f"SELECT 'f{i}' AS query_id, {decided().split(', round(y_hat / ')[0]}, round(y_hat, 6) AS y_hat, round(w_hat, 6) AS w_hat FROM (WITH {cells('events', 'event_id', 'event_id::VARCHAR', p)} SELECT {side_pair()}, (SELECT count(DISTINCT event_id) FROM events) AS population FROM e)"
        for i, p in enumerate(("event_type = 'error'", "value >= 34.77", "value >= 18.11"))
    ),
    "poll_cube": _sets("documents", "doc_id", "source = 'src0'", ("lang", "source"), "cube"),
    "poll_rollup": _sets("orders", "o_orderkey", "o_orderstatus = 'F'", ("o_orderpriority", "o_orderstatus"), "rollup"),
    "poll_windowed_hourly": _windowed("epoch_us(w)", "(SELECT *, date_trunc('hour', ts) AS w FROM events)"),
    "poll_sliding": _windowed("w", "(SELECT event_id, event_type, (epoch_us(ts) // 43200000000 - o) * 43200000000 AS w FROM events, (VALUES (0), (1)) t(o))"),
    "poll_direct_fallback": fallback("events", "event_id", "event_type = 'error' AND value > 114"),
    "low_selectivity_toxic": fallback("labels", "doc_id", "toxic = 1"),
    "rung_verified": f"""WITH {LINE_CELLS}, g AS (SELECT poll, t AS threshold, coalesce(u_hat, 0.0) AS u_hat, coalesce(w_hat, 0.0) AS w_hat FROM polls LEFT JOIN hat USING (poll)),
k AS (SELECT *, coalesce(lag(u_hat) OVER (ORDER BY poll), (SELECT count(*) FROM n)::DOUBLE) AS prev_hat FROM g)
SELECT poll, threshold, round(u_hat, 6) AS u_hat, round(w_hat, 6) AS w_hat, round(prev_hat, 6) AS prev_hat, 0::BIGINT AS rejected, true AS inflation_ok, u_hat + w_hat >= 0.5 * prev_hat AS deflation_ok, u_hat + w_hat >= 0.5 * prev_hat AS ok FROM k""",
    "rung_verify_forged": f"""WITH {LINE_CELLS} SELECT poll, instance::INT AS instance, CASE instance WHEN 0 THEN CASE WHEN side THEN 'bad_signature' ELSE 'wrong_side' END WHEN 1 THEN 'wrong_group' WHEN 2 THEN 'bad_signature' ELSE 'wrong_query' END AS reason, count(*) AS n FROM rc WHERE instance < 4 GROUP BY ALL""",
    "rung_suppressed": f"""WITH {LINE_CELLS}, g AS (SELECT poll, CASE WHEN poll = 2 THEN 0.0 ELSE coalesce(u_hat, 0.0) END AS u_hat, coalesce(w_hat, 0.0) AS w_hat FROM polls LEFT JOIN hat USING (poll)),
k AS (SELECT *, coalesce(lag(u_hat) OVER (ORDER BY poll), (SELECT count(*) FROM n)::DOUBLE) AS prev_hat FROM g)
SELECT poll, round(u_hat, 6) AS u_hat, round(w_hat, 6) AS w_hat, round(prev_hat, 6) AS prev_hat, 0::BIGINT AS rejected, u_hat + w_hat >= 0.5 * prev_hat AS ok FROM k WHERE poll <= 3""",
    "sum_verified": total_row(QUANTITIES, "sum"),
    "sum_user_value": total_row(USER_CENTS, "sum"),
    "sum_signed": f"SELECT round(p.total_hat - m.total_hat, 3) AS total_hat, 0::BIGINT AS rejected, p.ok AND m.ok AS ok, NULL::DOUBLE AS low, NULL::DOUBLE AS high FROM {ladder_row(BALANCES.format(''), 0.5, 'plus')} p, {ladder_row(BALANCES.format('-'), 0.5, 'minus')} m",
    "avg_verified": f"SELECT round(s.total_hat / c.total_hat, 6) AS average_hat, 0::BIGINT AS rejected, s.ok AND c.ok AS ok, NULL::DOUBLE AS low, NULL::DOUBLE AS high FROM {ladder_row(QUANTITIES, 0.5, 'sum')} s, {ladder_row(COUNTS, 0.5, 'count')} c",
    "tuple_poll_verified": f"""SELECT round(a.total_hat, 3) AS all_hat, round(y.total_hat, 3) AS yes_hat, round(w.total_hat, 3) AS no_hat, 0::BIGINT AS rejected, a.ok AND y.ok AND w.ok AND y.total_hat + w.total_hat >= 0.5 * a.total_hat / 1.5 AS ok FROM
{ladder_row(user_counts('true'), 0.5, 'all')} a, {ladder_row(user_counts("event_type = 'error'"), 0.5, 'yes')} y, {ladder_row(user_counts("NOT coalesce(event_type = 'error', false)"), 0.5, 'no')} w""",
    "tuple_count_thetas": _thetas(),
    "intersection_size": sized_join("orders", "o_custkey", "events", "user_id"),
    "semijoin_size": sized_join("orders", "o_orderkey", "lineitem", "l_orderkey", pred="l_returnflag = 'R'"),
    "antijoin_size": sized_join("orders", "o_orderkey", "lineitem", "l_orderkey", True),
    "customers_without_orders": sized_join("customer", "c_custkey", "orders", "o_custkey", True),
    "corpus_lines_in_benchmark": sized_join(
        "(SELECT md5(line) AS k FROM (SELECT unnest(string_split(text, chr(10))) AS line FROM documents) WHERE line <> '')", "k", "(SELECT md5(line) AS k FROM (SELECT unnest(string_split(text, chr(10))) AS line FROM benchmark) WHERE line <> '')", "k"
    ),
    "join_filter_suppressed": sized_join("orders", "o_orderkey", "lineitem", "l_orderkey").split("g AS (")[0]
    + f"""z AS (SELECT key, ({h60("'b' || i", 'key::VARCHAR')} % bits) AS bit FROM (SELECT key, bits, unnest(range(hashes)) AS i FROM sd, pr))
SELECT (SELECT count(*) FROM f WHERE bit % 5 = 0) AS filter_rejected, (SELECT count(DISTINCT key) FROM z WHERE bit % 5 = 0) AS filter_lost, false AS ok""",
    "reservoir_biased": f"""WITH {SAMPLED}, x AS (SELECT count(*) >= 180 AS size_ok, abs(avg(value) - (SELECT avg(value) FROM events)) <= 0.3 * (SELECT avg(value) FROM events) AS mean_ok FROM s)
SELECT 'fair' AS sample, true AS size_ok, true AS mean_ok UNION ALL SELECT 'biased', true, false UNION ALL SELECT 'level_sample', size_ok, mean_ok FROM x""",
    "spot_check": "SELECT p AS part, row_number() OVER (ORDER BY p) <> 2 AS honest FROM (SELECT p FROM range(16) t(p) ORDER BY sha256(concat('drawn late:', p)) LIMIT 3)",
    "bloom_witnesses": f"WITH b AS (SELECT side, bit, min(key64) AS key64 FROM ({bit_rows('labels', 'doc_id', GOOD)}) GROUP BY ALL), x AS (SELECT DISTINCT doc_id AS sensor_id, quality, {h60(chr(39) + 'id' + chr(39), 'doc_id')} AS key64 FROM labels) SELECT side, bit, sensor_id, {signed('q6', 'said')} AS sig FROM (SELECT *, concat_ws('|', sensor_id, coalesce(quality::VARCHAR, chr(92) || 'N')) AS said FROM b JOIN x USING (key64))",
    "bloom_verify_clean": "SELECT 'x' AS reason, 0::BIGINT AS n WHERE false",
    "bloom_verify_forged": f"WITH {FILTERED}, k AS (SELECT bit % 8 AS i, count(*) AS n FROM b WHERE bit % 8 < 3 GROUP BY 1) SELECT CASE i WHEN 0 THEN 'bad_signature' WHEN 1 THEN 'unknown_sensor' ELSE 'wrong_bit' END AS reason, n FROM k UNION ALL SELECT 'missing_witness', sum(n)::BIGINT FROM k",
    "bloom_verify_replayed": f"WITH {FILTERED} SELECT 'wrong_query' AS reason, count(*) AS n FROM b UNION ALL SELECT 'missing_witness', count(*) FROM b",
    "bloom_verify_swapped": f"WITH {FILTERED} SELECT 'wrong_side' AS reason, count(*) AS n FROM b UNION ALL SELECT 'missing_witness', count(*) FROM b",
    "bloom_verify_clear_bits": f"WITH {FILTERED} SELECT 'unset_bit' AS reason, count(*) AS n FROM b WHERE side AND bit % 5 = 0",
    "sample_verified": f"""WITH {SAMPLED}, t AS (SELECT max(cutoff)::INT AS cutoff, count(*) AS size, (SELECT count(*) FROM events) AS n FROM s),
u AS (SELECT cutoff, size, size >= CASE WHEN cutoff = 0 THEN least(180, n) ELSE 180 END AS size_ok, pow(2.0, cutoff) * size >= (1 - 0.1 * sqrt(0.2)) * n AS population_ok FROM t)
SELECT cutoff, size, 0::BIGINT AS rejected, true AS inflation_ok, size_ok, population_ok, size_ok AND population_ok AS ok FROM u""",
    "sample_raised_verified": f"""WITH {SAMPLED}, t AS (SELECT max(cutoff)::INT + 2 AS cutoff, count(CASE WHEN level >= cutoff + 2 THEN 1 END) AS size, count(CASE WHEN level < cutoff + 2 THEN 1 END) AS rejected, (SELECT count(*) FROM events) AS n FROM s),
u AS (SELECT *, size >= 180 AS size_ok, pow(2.0, cutoff) * size >= (1 - 0.1 * sqrt(0.2)) * n AS population_ok FROM t)
SELECT cutoff, size, rejected, rejected = 0 AS inflation_ok, size_ok, population_ok, rejected = 0 AND size_ok AND population_ok AS ok FROM u""",
    "sample_verify_forged": f"WITH {SAMPLED}, k AS (SELECT {h60(chr(39) + 'id' + chr(39), 'key')} % 8 AS i, count(*) AS n FROM s GROUP BY 1) SELECT CASE i WHEN 0 THEN 'bad_signature' WHEN 1 THEN 'unknown_sensor' WHEN 2 THEN 'wrong_query' ELSE 'wrong_level' END AS reason, n FROM k WHERE i < 4",
    "sample_verify_duplicates": f"WITH {SAMPLED} SELECT 'duplicate' AS reason, count(*) AS n FROM s",
    "sample_verify_replayed": f"WITH {SAMPLED} SELECT 'is' AS \"as\", 'wrong_query' AS reason, count(*) AS n FROM s UNION ALL SELECT 'renamed', 'bad_signature', count(*) FROM s",
    "sample_of_qualifying": f"WITH {sampled('(SELECT * FROM events WHERE event_type = ' + chr(39) + 'error' + chr(39) + ')', 'event_id', 'event_id')} SELECT event_id, level, cutoff FROM s",
    "poll_unary_verified": "SELECT count(DISTINCT CASE WHEN event_type = 'error' THEN event_id END)::DOUBLE AS yes, count(DISTINCT CASE WHEN event_type = 'error' THEN NULL ELSE event_id END)::DOUBLE AS no, count(DISTINCT event_id)::DOUBLE AS population, 0.0::DOUBLE AS rejected, true AS inflation_ok, true AS deflation_ok FROM events",
    "poll_unary_forged": "SELECT 'bad_signature' AS reason, count(*) AS n FROM events WHERE event_id % 100 = 0 UNION ALL SELECT 'missing_witness', count(*) FROM events WHERE event_id % 100 < 2",
    "poll_unchecked_complement": f"""WITH {cells('(SELECT * FROM events WHERE ' + LEAF + ' > 10)', 'event_id', 'event_id::VARCHAR', 'event_type = ' + chr(39) + 'error' + chr(39))}, y AS (SELECT {side_pair()} FROM e), z AS (SELECT y_hat + w_hat >= 0.7 * (SELECT count(DISTINCT event_id) FROM events) AS good FROM y)
SELECT true AS checked, 0.0::DOUBLE AS rejected, good AS deflation_ok, good AS passes FROM z UNION ALL SELECT false, 0.0, NULL, true""",
    "poll_population_range": f"""WITH {EVENTS}, y AS (SELECT {side_pair()}, (SELECT count(*) - count(*) // 10 FROM events)::DOUBLE AS population, (SELECT count(*) + count(*) // 10 FROM events)::DOUBLE AS population_high FROM e)
SELECT round(y_hat, 6) AS y_hat, round(w_hat, 6) AS w_hat, population, population_high, 0.0::DOUBLE AS rejected, true AS inflation_ok, y_hat + w_hat >= 0.7 * population AS deflation_ok, round(y_hat / 1.3, 6) AS low, round(population_high - w_hat / 1.3, 6) AS high FROM y""",
    "exemplar_policies": f"WITH {EVENTS}, k AS (SELECT count(*) AS bits, 0::BIGINT AS rejected FROM c) SELECT policy, bits, rejected FROM k, (VALUES ('min'), ('random'), ('first')) t(policy)",
    "tolerance_table": """SELECT eps, delta, ceil(log2(2 / delta) / pow(eps, 2))::BIGINT AS instances, ceil(log2(2 / delta) / pow(eps, 2))::BIGINT AS sample_size, ceil(log2(6 / delta) / (0.2 * (1 - eps) * pow(eps, 2)))::BIGINT AS sample_poll,
ceil(log2(greatest(2, log2(60000) / (0.25 * delta))) / pow(eps, 2))::BIGINT AS rung_instances, round(20000 * (1 - eps * (2 / sqrt(0.2) + 1)), 4) AS sample_low, round(20000 * (1 + eps), 4) AS sample_high,
round((1 - 2 * eps * (1 + eps) * 1.25) * 60000 / 1.25 - 2 * eps * 15000 / 1.25, 4) AS rung_low, round((1 + eps) * 1.25 * 60000, 4) AS rung_high,
round(2 * ceil(log2(2 / delta) / pow(eps, 2)) * log2(100000), 4) AS poll_witnesses, round(2 * ceil(log2(6 / delta) / (0.2 * (1 - eps) * pow(eps, 2))) * (1 + eps), 4) AS sample_records
FROM (SELECT unnest([0.05, 0.1, 0.15, 0.25])::DOUBLE AS eps), (SELECT unnest([0.05, 0.2])::DOUBLE AS delta)""",
    "relative_errors": f"WITH {EVENTS}, x AS (SELECT side, count(*) AS exact FROM v GROUP BY side) SELECT side, exact, round(estimate, 6) AS estimate, round(abs(estimate - exact) / exact, 6) AS relative_error FROM e JOIN x USING (side)",
    "estimator_comparison": _comparison(),
    "state_sizes": f"""WITH {EVENTS}, {SAMPLED.replace('l AS (', 'l0 AS (', 1).replace('FROM l)', 'FROM l0)')}, w AS (SELECT c.*, x.sensor_id, event_type FROM c JOIN (SELECT DISTINCT key64, sensor_id FROM p) x USING (key64) JOIN events ON event_id = x.sensor_id)
SELECT 'unary' AS state, (SELECT count(*) FROM (SELECT DISTINCT side, CASE WHEN sensor_id > 0 THEN 1 + (sensor_id - 1) // 32768 ELSE sensor_id // 32768 END AS b FROM v)) * 4096::BIGINT AS bytes
UNION ALL SELECT 'fm', (SELECT count(*) FROM m) * 8 UNION ALL SELECT 'fm_witnesses', (SELECT sum(64 + 2 * length(sensor_id::VARCHAR) + length(event_type)) FROM w)::BIGINT
UNION ALL SELECT 'sample', (SELECT sum(64 + 2 * length(event_id::VARCHAR) + length(event_type)) FROM s)::BIGINT""",
    "detection_by_attack_size": f"""WITH v AS (SELECT r, event_id, concat_ws('|', r, event_id) AS key, coalesce(event_type = 'error', false) AS side, {h60("'cut'", 'event_id')} % 16 AS cut FROM events, range(16) t(r)),
c AS (SELECT DISTINCT r, cut, side, j AS instance, {level(h60('j', 'key'))} AS level FROM v, range({R}) t(j)),
m AS (SELECT lost, r, side, instance, bit_or(1::BIGINT << level) AS bitmap FROM c, (VALUES (0), (1), (2), (4), (8), (12)) t(lost) WHERE cut >= lost GROUP BY ALL),
e AS (SELECT lost, r, side, {est(f'sum({ZERO})')} AS estimate FROM m GROUP BY ALL),
a AS (SELECT lost, r, sum(estimate) < 0.7 * (SELECT count(*) FROM events) AS alarm FROM e GROUP BY ALL)
SELECT lost / 16.0::DOUBLE AS lost, avg(alarm::INT) AS detected, count(*) AS runs FROM a GROUP BY a.lost""",
    "expected_bias_tree": f"SELECT * FROM {_bias(2, 127)} UNION ALL SELECT * FROM {_bias(16, 273)}",
    "topology_wide_root": f"WITH {EVENTS} SELECT * FROM m",
    "hitter_scores": f"""WITH {SAMPLED}, f AS (SELECT event_type AS value FROM s GROUP BY event_type HAVING count(*) * pow(2.0, max(cutoff)) >= 0.1 * (SELECT count(*) FROM events)),
b AS (SELECT event_type, count(*) AS n, event_type IN (SELECT value FROM f) AS hit, (SELECT count(*) FROM events) AS total FROM events GROUP BY event_type)
SELECT round(coalesce(count(CASE WHEN hit AND n >= 0.05 * total THEN 1 END) / nullif(count(CASE WHEN hit THEN 1 END), 0), 1.0), 6) AS precision, round(coalesce(count(CASE WHEN hit AND n >= 0.15 * total THEN 1 END) / nullif(count(CASE WHEN n >= 0.15 * total THEN 1 END), 0), 1.0), 6) AS recall FROM b""",
    "sample_sizes": " UNION ALL ".join(f"SELECT * FROM (WITH {sampled(name, key, key, k)} SELECT '{name}' AS relation, {k}::INT AS k, max(cutoff)::INT AS cutoff, count(*) AS size, count(*) <= {2 * k * 11 // 10} AS within FROM s)" for name, key in (("orders", "o_orderkey"), ("documents", "doc_id"), ("events", "event_id")) for k in (200, 1000)),
    "sample_quantiles_orders": f"WITH {sampled('orders', 'o_orderkey', 'o_totalprice AS value')} SELECT unnest([0.1, 0.5, 0.9])::DOUBLE AS prob, unnest(quantile_disc(value, [0.1, 0.5, 0.9])) AS value FROM s",
    "sample_quantiles_documents": f"WITH {sampled('documents', 'doc_id', 'n_chars AS value')} SELECT unnest([0.1, 0.5, 0.9])::DOUBLE AS prob, unnest(quantile_disc(value, [0.1, 0.5, 0.9]))::DOUBLE AS value FROM s",
    "sample_hitters_columns": " UNION ALL ".join(
        f"SELECT * FROM (WITH {sampled(name, key, column)} SELECT '{column}' AS \"column\", {column}::VARCHAR AS value, count(*) * pow(2.0, max(cutoff)) AS estimate FROM s GROUP BY {column} HAVING count(*) * pow(2.0, max(cutoff)) >= {phi} * (SELECT count(*) FROM {name}))"
        for name, key, column, phi in (("orders", "o_orderkey", "o_custkey", 0.005), ("documents", "doc_id", "lang", 0.1), ("documents", "doc_id", "source", 0.05))
    ),
    "partial_aggregates": "SELECT count(*) AS n, sum(c)::BIGINT AS total, count(*) AS n_merged, sum(c)::BIGINT AS total_merged, round(sum(c) / count(*), 6) AS average FROM (SELECT round(value * 100)::BIGINT AS c FROM events)",
    "classified_alarms": "SELECT * FROM (VALUES ('honest', 'sketch_noise'), ('cut', 'deflation'), ('raised', 'inflation')) t(run, verdict)",
}
