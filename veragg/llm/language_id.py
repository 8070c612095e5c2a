"""Language identification by multinomial naive Bayes over hashed character n-grams.

Learning counts n-grams per language over a bounded sample of the labelled rows (per_language, in order of a hash of the
id) and smooths them into a matrix of log probabilities, languages x buckets. The matrix is broadcast: its size is fixed by
the number of languages and buckets. Scoring takes Arrow batches; the n-grams of many texts form one sparse matrix (row
offsets and bucket indices), whose product with the log probabilities is a gather and a segmented sum in numpy. Whole texts
are read, in slices of bounded size.

Defined cases. A text that is null or has no letter is `und` with score 0. With no labelled row every text is `und`. Ties
go to the first language by name. Repeated rows are predicted alike.
"""

from __future__ import annotations

from collections.abc import Iterator
from dataclasses import dataclass

import numpy as np
import pyarrow as pa
from pyspark.sql import Column, DataFrame, SparkSession
from pyspark.sql import functions as F

UNKNOWN = "und"
SLICE = 1 << 18  # code points worked on at once


@dataclass(frozen=True)
class Settings:
    """orders: lengths of n-grams. bits: of the bucket index. per_language: labelled texts learned from for each language,
    a bound on the sample. most_languages: more different labels than this are an error, as the matrix that
    is broadcast has a column for each (64 MB at the bound). smoothing: added to every count. evidence: n-grams that the score counts at most."""

    orders: tuple[int, ...] = (1, 2, 3)
    bits: int = 15
    per_language: int = 1000
    most_languages: int = 500
    smoothing: float = 0.5
    evidence: int = 40


@dataclass(frozen=True)
class Model:
    languages: tuple[str, ...]
    log_p: np.ndarray  # buckets x languages, float32
    settings: Settings


def held_out(doc_id: Column) -> Column:
    return F.coalesce(F.crc32(doc_id.cast("string").cast("binary")) % 4 == 2, F.lit(False))


def _points(text: str) -> np.ndarray:
    return np.frombuffer(f" {text.lower()} ".encode("utf-32-le", "surrogatepass"), np.uint32)


def buckets(points: np.ndarray, orders: tuple[int, ...], bits: int) -> list[np.ndarray]:
    """For each order the bucket of the n-gram that starts at each place; the last order-1 places are left out."""
    out, mixed = [], np.zeros(len(points), np.uint64)
    for n in range(1, max(orders) + 1):
        keep = len(points) - n + 1
        if keep <= 0:
            break
        mixed = (mixed[:keep] ^ points[n - 1 :].astype(np.uint64)) * np.uint64(0x9E3779B97F4A7C15)
        mixed ^= mixed >> np.uint64(29)
        if n in orders:
            out.append(((mixed * np.uint64(0xBF58476D1CE4E5B9)) >> np.uint64(64 - bits)).astype(np.int32))
    return out


def _pieces(text: str, longest: int) -> Iterator[np.ndarray]:
    """The code points in slices that overlap by longest - 1, so that each n-gram starts in one slice."""
    points = _points(text)
    for at in range(0, max(1, len(points)), SLICE):
        yield points[at : at + SLICE + longest - 1], min(SLICE, len(points) - at)


def _count(texts: list[str], settings: Settings) -> np.ndarray:
    total = np.zeros(1 << settings.bits, np.int64)
    for text in texts:
        for points, own in _pieces(text, max(settings.orders)):
            for b in buckets(points, settings.orders, settings.bits):
                total += np.bincount(b[:own], minlength=len(total))
    return total


def learn(docs: DataFrame, settings: Settings = Settings()) -> Model:
    """docs: doc_id, text, lang. Rows without a text or lang are left out."""
    known = docs.where(F.col("text").isNotNull() & F.col("lang").isNotNull())
    counts = {r["lang"]: r["n"] for r in known.groupBy("lang").agg(F.count(F.lit(1)).alias("n")).limit(settings.most_languages + 1).collect()}
    if len(counts) > settings.most_languages:
        raise ValueError(f"more than {settings.most_languages} different labels: these are not languages")
    if not counts:
        return Model((), np.zeros((1 << settings.bits, 0), np.float32), settings)
    # Each language keeps the ids whose hash falls below its share, so the sample is bounded in expectation and spread evenly.
    draw = F.pmod(F.xxhash64("doc_id", F.lit("sample")), F.lit(1 << 30)).cast("long")
    share = F.create_map(*[x for lang, n in sorted(counts.items()) for x in (F.lit(lang), F.lit(int((1 << 30) * min(1.0, settings.per_language / n))))])
    sample = known.where(draw < F.element_at(share, F.col("lang"))).select("lang", "text")
    used = settings

    def tally(batches: Iterator[pa.RecordBatch]) -> Iterator[pa.RecordBatch]:
        sums: dict[str, np.ndarray] = {}
        for batch in batches:
            for lang, text in zip(batch.column("lang").to_pylist(), batch.column("text")):
                got = _count([text.as_py()], used)
                sums[lang] = sums[lang] + got if lang in sums else got
        for lang, got in sums.items():
            at = np.flatnonzero(got)
            yield pa.RecordBatch.from_arrays([pa.array([lang] * len(at), pa.string()), pa.array(at, pa.int32()), pa.array(got[at], pa.int64())], ["lang", "bucket", "n"])

    rows = sample.mapInArrow(tally, "lang string, bucket int, n long").groupBy("lang", "bucket").agg(F.sum("n").alias("n")).toPandas()
    languages = tuple(sorted(counts))
    found = np.full((1 << settings.bits, len(languages)), settings.smoothing)
    place = {lang: i for i, lang in enumerate(languages)}
    np.add.at(found, (rows["bucket"].to_numpy(np.int64), rows["lang"].map(place).to_numpy(np.int64)), rows["n"].to_numpy(np.float64))
    return Model(languages, np.log(found / found.sum(axis=0)).astype(np.float32), settings)


def score(texts: list[str | None], model: Model) -> tuple[list[str], np.ndarray]:
    """The language and a score from 0 to 1 for each text: the posterior when at most `evidence` n-grams count."""
    s = model.settings
    n_texts, n_langs, longest = len(texts), len(model.languages), max(s.orders)
    sums, grams = np.zeros((n_texts, n_langs), np.float64), np.zeros(n_texts, np.int64)
    spoken = np.array([t is not None and n_langs > 0 and any(map(str.isalpha, t)) for t in texts], bool)
    held: list[tuple[int, np.ndarray, int]] = []
    size = 0

    def flush() -> None:
        """One sparse product for the texts that are held."""
        indices, rows = [], []
        for row, points, own in held:
            for b in buckets(points, s.orders, s.bits):
                indices.append(b[:own])
                rows.append(row)
        if indices:
            offsets = np.cumsum([0] + [len(i) for i in indices[:-1]])
            part = np.add.reduceat(model.log_p[np.concatenate(indices)], offsets, axis=0, dtype=np.float64)
            np.add.at(sums, rows, part)
            np.add.at(grams, rows, [len(i) for i in indices])
        held.clear()

    for row in np.flatnonzero(spoken):
        for points, own in _pieces(texts[row], longest):
            if own > 0:
                held.append((int(row), points, own))
                size += len(points)
            if size >= SLICE:
                flush()
                size = 0
    flush()
    if not n_langs:
        return [UNKNOWN] * n_texts, np.zeros(n_texts)
    best = sums.argmax(axis=1)
    counted = np.minimum(1.0, s.evidence / np.maximum(grams, 1))[:, None]
    odds = np.exp((sums - sums.max(axis=1, keepdims=True)) * counted)
    top = np.where(spoken, 1.0 / odds.sum(axis=1), 0.0)
    return [model.languages[b] if ok else UNKNOWN for b, ok in zip(best, spoken)], np.clip(top, 0.0, 1.0)


def predicted(text: Column, model: Model, spark: SparkSession) -> Column:
    """struct<lang_pred, score> of a text. Only the texts go to Python and only the answers come back."""
    shared = spark.sparkContext.broadcast(model)

    @F.arrow_udf("lang_pred string, score double")
    def classify(texts: pa.Array) -> pa.Array:
        langs, tops = [], []
        for at in range(0, len(texts), 512):
            lang, top = score(texts.slice(at, 512).to_pylist(), shared.value)
            langs.extend(lang)
            tops.append(top)
        found = np.concatenate(tops) if tops else np.zeros(0)
        return pa.StructArray.from_arrays([pa.array(langs, pa.string()), pa.array(found, pa.float64())], ["lang_pred", "score"])

    return classify(text)


def predict(docs: DataFrame, model: Model, keep: tuple[str, ...] = ("doc_id",)) -> DataFrame:
    """The columns keep, lang_pred and score for each row of docs (text)."""
    rows = docs.select(*keep, predicted(F.col("text"), model, docs.sparkSession).alias("__found"))
    return rows.select(*keep, F.col("__found.lang_pred").alias("lang_pred"), F.col("__found.score").alias("score"))


def identified(docs: DataFrame, model: Model, least_score: float = 0.5) -> DataFrame:
    """The rows of docs whose language is known with at least the score, with the columns of docs."""
    rows = docs.withColumn("__found", predicted(F.col("text"), model, docs.sparkSession))
    return rows.where((F.col("__found.lang_pred") != UNKNOWN) & (F.col("__found.score") >= least_score)).select(*docs.columns)
