"""The corpus operators as queries over the table of documents, and their SQL where SQL can say it."""

from __future__ import annotations

from collections.abc import Callable

from pyspark.sql import DataFrame, SparkSession
from pyspark.sql import functions as F

from . import fingerprints, language_id, license_scan, packing, piece_encoding, pseudonyms, quality_rules, secret_ledger, sharding, simhash
from .common import documents

#: Files of public tokenizers, by name in the _tokenizer_assets module.
BYTE_BPE, PIECE_BPE = "byte_bpe_50k.json", "piece_bpe_32k.model"
#: The key of the pseudonyms; an operator of the library passes a secret of their own.
KEY = "pseudonym key"


def tokenizer_file(name: str) -> str:
    from veragg import _tokenizer_assets

    return _tokenizer_assets.path(name)


def op1_quality_rules(spark: SparkSession, sf_dir: str) -> DataFrame:
    """Quality verdicts by line frequency, by the plain rule. Null texts are empty and fail for lack of words, a null source is a
    host of its own, repeated rows get a row each and count once on their host, an empty table gives no rows, other columns are
    not looked at, long texts are read whole."""
    out = quality_rules.verdicts(documents(spark, sf_dir))
    return out.select("doc_id", "n_words", "word_chars", "n_symbols", "n_dup_lines", "n_repeat_words", "base_failed", "kept", "removed_lines", "removed_words", "depleted")


def op2_secret_ledger(spark: SparkSession, sf_dir: str) -> DataFrame:
    """Secrets in every text, scanned once for each distinct text and rule version that the ledger beside the table
    (secret_ledger.parquet, empty where there is none) lacks. Null texts are empty, repeated rows are paths of their own, an empty
    table gives no rows, other columns are not looked at."""
    docs = documents(spark, sf_dir)
    found = secret_ledger.findings(docs, secret_ledger.ledger_at(spark, f"{sf_dir}/secret_ledger.parquet"))
    rows = secret_ledger.to_paths(docs.select("doc_id", secret_ledger.blob_of(F.col("text")).alias("blob")), found)

    def count(kind: str):
        return F.size(F.filter("spans", lambda s: s["kind"] == kind)).cast("long").alias(f"n_{kind}")

    base = F.filter("spans", lambda s: s["kind"].isin("assign", "access", "hex"))
    return rows.select("doc_id", count("assign"), count("access"), count("hex"), F.sha2(secret_ledger.span_text(base), 256).alias("base_sha256"), secret_ledger.span_text(F.col("spans")).alias("spans"))


def op3_fingerprints(spark: SparkSession, sf_dir: str) -> DataFrame:
    """Canonical digests of texts and of their edited texts. Null texts are empty, null and repeated ids are documents of their own
    (nulls first, ties by text), an empty table gives no rows, other columns are not looked at, long texts are read whole."""
    return fingerprints.edited_pairs(documents(spark, sf_dir))


def op4_language_id(spark: SparkSession, sf_dir: str) -> DataFrame:
    """Languages by naive Bayes learned from rows that are not held out. Null texts and texts without a letter are `und`, rows without
    a label or id are predicted like others (a null id is not held out), ties go to the first label by name, an empty table gives
    no rows, other columns are not looked at, long texts are read whole."""
    docs = documents(spark, sf_dir).select("doc_id", "text", "lang", language_id.held_out(F.col("doc_id")).alias("held_out"))
    model = language_id.learn(docs.where(~F.col("held_out")))
    return language_id.predict(docs, model, keep=("doc_id", "held_out"))


def op5_sharding(spark: SparkSession, sf_dir: str) -> DataFrame:
    """Shards of near equal bytes. Null texts have no bytes, equal texts stay together, repeated rows get slots of their own, null ids
    come first within their part, an empty table gives no rows, other columns are not looked at."""
    return sharding.sharded(documents(spark, sf_dir))


def op6_simhash(spark: SparkSession, sf_dir: str) -> DataFrame:
    """Fingerprints and their components. Null and empty texts have fingerprint zero and are linked like any other, repeated rows share
    a component, null ids name none unless all of it are null, an empty table gives no rows, other columns are not looked at, long
    texts are read whole."""
    return simhash.grouped(documents(spark, sf_dir))


def op7_license_scan(spark: SparkSession, sf_dir: str) -> DataFrame:
    """License phrases and templates in texts. Null, empty and wordless texts have no place, no label and score 0, repeated rows are
    scanned alike, an empty table gives no rows, other columns are not looked at, long texts are read whole."""
    rows = license_scan.scan(documents(spark, sf_dir))
    return rows.select("doc_id", "n_words", "n_base", "first_word", "last_word", "base_labels", "labels", "score")


def op8_packing(spark: SparkSession, sf_dir: str) -> DataFrame:
    """Token pieces of power-of-two length. Null and empty texts have the end token only, repeated rows and null ids are packed each
    for itself, an empty table gives no rows, other columns are not looked at, long texts are cut into many pieces."""
    return packing.packed(documents(spark, sf_dir), tokenizer_file(BYTE_BPE))


def op9_piece_encoding(spark: SparkSession, sf_dir: str) -> DataFrame:
    """Piece ids and decoded texts as digests. Null and empty texts have no ids and decode to the empty text, repeated rows are encoded
    alike, an empty table gives no rows, other columns are not looked at, long texts are encoded whole."""
    return piece_encoding.encoded(documents(spark, sf_dir), tokenizer_file(PIECE_BPE))


def op10_pseudonyms(spark: SparkSession, sf_dir: str) -> DataFrame:
    """Texts with pseudonyms and counts by kind. Null stays null and empty empty, repeated rows get equal texts, null ids are kept, an
    empty table gives no rows, other columns are not looked at, long texts are read whole in linear time."""
    return pseudonyms.report(documents(spark, sf_dir), KEY)


QUERIES: dict[str, Callable[[SparkSession, str], DataFrame]] = {
    "op1_quality_rules": op1_quality_rules,
    "op2_secret_ledger": op2_secret_ledger,
    "op3_fingerprints": op3_fingerprints,
    "op4_language_id": op4_language_id,
    "op5_sharding": op5_sharding,
    "op6_simhash": op6_simhash,
    "op7_license_scan": op7_license_scan,
    "op8_packing": op8_packing,
    "op9_piece_encoding": op9_piece_encoding,
    "op10_pseudonyms": op10_pseudonyms,
}

_WORDS = r"regexp_extract_all(coalesce(text, ''), '[^\x20\x09-\x0D]+')"



def _secret_spans(rank: int, rule: secret_ledger.Rule) -> str:
    """Spans of one rule: pieces between matches and matches alternate, so their lengths give the places."""
    pattern = "[0-9a-f]{32,}" if rule.kind == "hex" else rule.pattern
    p = "'" + pattern.replace("'", "''") + "'"
    return f"""SELECT doc_id, {rank} AS rank, '{rule.kind}' AS kind, part[i] AS part,
  list_sum(list_transform(pieces[1:i], lambda x: length(x))) + coalesce(list_sum(list_transform(found[1:i - 1], lambda x: length(x))), 0) AS a, length(found[i]) AS n
  FROM (SELECT doc_id, pieces, found, part, unnest(range(1, len(found) + 1)) AS i FROM (SELECT doc_id, regexp_split_to_array(t, {p}) AS pieces, regexp_extract_all(t, {p}) AS found, regexp_extract_all(t, {p}, {rule.group}) AS part FROM d WHERE regexp_matches(t, {p})))
  WHERE length(part[i]) >= {rule.least}"""


def _secrets_sql() -> str:
    spans = " UNION ALL ".join(_secret_spans(rank, rule) for rank, rule in enumerate(secret_ledger.RULES))
    said = "string_agg(kind || ':' || a::BIGINT || ':' || (a + n)::BIGINT, ',' ORDER BY a, rank)"
    return f"""WITH d AS (SELECT doc_id, coalesce(text, '') AS t FROM documents), s AS ({spans}),
g AS (SELECT doc_id, count(CASE WHEN kind = 'assign' THEN 1 END) AS n_assign, count(CASE WHEN kind = 'access' THEN 1 END) AS n_access, count(CASE WHEN kind = 'hex' THEN 1 END) AS n_hex,
  {said} FILTER (WHERE rank < 3) AS base, {said} AS spans FROM s GROUP BY doc_id)
SELECT doc_id, coalesce(n_assign, 0) AS n_assign, coalesce(n_access, 0) AS n_access, coalesce(n_hex, 0) AS n_hex, sha256(coalesce(base, '')) AS base_sha256, coalesce(spans, '') AS spans FROM d LEFT JOIN g USING (doc_id)"""


ORACLE_SQL: dict[str, str] = {
    "op1_quality_rules": rf"""
WITH d AS (SELECT doc_id, source, coalesce(text, '') AS text, {_WORDS} AS w FROM documents),
win AS (SELECT doc_id, unnest(range(1, len(w) - 1)) AS i, w FROM d WHERE len(w) > 3),
tri AS (SELECT doc_id, i, count(*) OVER (PARTITION BY doc_id, w[i], w[i + 1], w[i + 2]) AS c FROM win),
rep AS (SELECT doc_id, count(DISTINCT i + k) AS n FROM tri, (VALUES (0), (1), (2)) AS t(k) WHERE c > 1 GROUP BY doc_id),
sp AS (SELECT doc_id, source, text, unnest(string_split(text, chr(10))) AS line, generate_subscripts(string_split(text, chr(10)), 1) AS pos FROM d),
ln AS (SELECT doc_id, source, text, pos, line,
  trim(regexp_replace(regexp_replace(lower(line), '[0-9]+', '0', 'g'), '[\x20\x09-\x0D]+', ' ', 'g'), ' ') AS norm,
  len(regexp_extract_all(line, '[^\x20\x09-\x0D]+')) AS lw FROM sp WHERE regexp_matches(line, '[^\x20\x09-\x0D]')),
dup AS (SELECT doc_id, count(*) - count(DISTINCT line) AS n FROM ln GROUP BY doc_id),
freq AS (SELECT source, norm FROM ln GROUP BY source, norm HAVING count(DISTINCT doc_id) + max((doc_id IS NULL)::INT) > 100),
gone AS (SELECT doc_id, count(*) AS n, sum(lw) AS words FROM ln JOIN freq ON ln.source IS NOT DISTINCT FROM freq.source AND ln.norm = freq.norm GROUP BY doc_id),
f AS (SELECT d.doc_id, len(w) AS n_words, length(regexp_replace(text, '[\x20\x09-\x0D]+', '', 'g')) AS word_chars,
  length(text) - length(regexp_replace(text, '[#*$%&|<>]', '', 'g')) AS n_symbols,
  coalesce(dup.n, 0) AS n_dup_lines, coalesce(rep.n, 0) AS n_repeat_words, coalesce(gone.n, 0) AS removed_lines, coalesce(gone.words, 0) AS removed_words
  FROM d LEFT JOIN dup USING (doc_id) LEFT JOIN rep USING (doc_id) LEFT JOIN gone USING (doc_id)),
v AS (SELECT *, (n_words < 50 OR 100 * n_repeat_words > 50 * n_words) AS base_failed,
  (removed_words > 0 AND (n_words - removed_words < 50 OR n_words - removed_words < 0.3 * n_words)) AS depleted FROM f)
SELECT doc_id, n_words::BIGINT AS n_words, word_chars::BIGINT AS word_chars, n_symbols::BIGINT AS n_symbols, n_dup_lines::BIGINT AS n_dup_lines,
  n_repeat_words::BIGINT AS n_repeat_words, base_failed, (NOT base_failed AND NOT depleted) AS kept,
  removed_lines::BIGINT AS removed_lines, removed_words::BIGINT AS removed_words, depleted FROM v""",
    "op2_secret_ledger": _secrets_sql(),
}
