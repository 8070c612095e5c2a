"""Quality rules by cross-document line frequency.

Lines are normalised and hashed; for each host the distinct documents that carry a line are counted; lines above the
limit are removed, and documents that lose too much are rejected. Everything runs in DataFrame expressions.

Defined cases. A null text is an empty text. A null host is a host of its own. Rows that repeat a document count as one; rows
without an id count as one document. Texts without a line that holds a word lose nothing. Columns other than doc_id, text and
source are not looked at, whatever their names.

Two parameters soften the rule for corpora that still hold their copies. distinct="texts" counts different texts in place of
ids, so exact copies on a host are one document. keep_first leaves a frequent line in the document of least id that carries it
(a null id never is the least), so a group of near copies leaves one whole document.
"""

from __future__ import annotations

from dataclasses import dataclass

from pyspark.sql import Column, DataFrame
from pyspark.sql import functions as F

from .common import let, settle, words_of

SYMBOLS = "[#*$%&|<>]"


@dataclass(frozen=True)
class LineRules:
    """max_docs_per_host: a line on more documents of a host is removed. min_share: a document keeps at least this share
    of its words. min_words: and at least so many. max_repeat_percent: of words in repeated windows. distinct: what is counted
    on a host, documents or texts. keep_first: whether the first document that carries a frequent line keeps it."""

    max_docs_per_host: int = 100
    min_share: float = 0.3
    min_words: int = 50
    max_repeat_percent: int = 50
    distinct: str = "documents"
    keep_first: bool = False


#: For corpora from which copies were not removed yet.
WITH_COPIES = LineRules(distinct="texts", keep_first=True)


def _holds_word(line: Column) -> Column:
    return line.rlike("[^\\x20\\x09-\\x0D]")


def _repeated_words(words: Column) -> Column:
    """Words that stand in a three-word window found twice or more in the text. Windows are sorted by hash together with
    their place; neighbours of equal hash are repeats, and the covered words follow from the sorted places."""

    def covered(places: Column) -> Column:
        start = F.struct(F.lit(-3).alias("last"), F.lit(0).alias("n"))
        return F.aggregate(places, start, lambda a, p: F.struct(p.alias("last"), (a["n"] + F.least(F.lit(3), p - a["last"])).alias("n")), lambda a: a["n"])

    def repeats(ordered: Column) -> Column:
        def place(x: Column, j: Column) -> Column:
            twin = F.coalesce(F.get(ordered, j - 1)["h"] == x["h"], F.lit(False)) | F.coalesce(F.get(ordered, j + 1)["h"] == x["h"], F.lit(False))
            return F.when(twin, x["i"])

        return covered(F.sort_array(F.filter(F.transform(ordered, place), lambda p: p.isNotNull())))

    def windows(w: Column) -> Column:
        return F.transform(F.sequence(F.lit(0), F.size(w) - 3), lambda i: F.xxhash64(F.get(w, i), F.get(w, i + 1), F.get(w, i + 2)))

    def of_hashes(h: Column) -> Column:
        tagged = F.transform(h, lambda x, i: F.struct(x.alias("h"), i.alias("i")))
        return F.when(F.size(F.array_distinct(h)) == F.size(h), 0).otherwise(let(F.sort_array(tagged), repeats))

    return let(words, lambda w: F.when(F.size(w) < 4, 0).otherwise(let(windows(w), of_hashes)))


def facts_of(text: Column) -> Column:
    """struct of the features that need one text only: n_words, word_chars, n_symbols, n_dup_lines, n_repeat_words."""
    lines = F.filter(F.split(text, "\n"), _holds_word)
    repeated = let(lines, lambda x: (F.size(x) - F.size(F.array_distinct(x))).cast("long"))

    def of_parts(parts: Column) -> Column:
        """parts: what stands between single blanks, so there is one blank less than parts."""
        words = F.filter(parts, lambda w: w != "")
        return let(words, lambda w: F.struct(
            F.size(w).cast("long").alias("n_words"), (F.length(text) - F.size(parts) + 1).cast("long").alias("word_chars"), F.regexp_count(text, F.lit(SYMBOLS)).cast("long").alias("n_symbols"),
            repeated.alias("n_dup_lines"), _repeated_words(w).cast("long").alias("n_repeat_words")))

    return let(F.split(text, "[\\x20\\x09-\\x0D]", -1), of_parts)


def normalised(line: Column) -> Column:
    """Lower case, one space for blanks, one 0 for a run of digits, nothing around."""
    return F.trim(F.regexp_replace(F.regexp_replace(F.lower(line), "[0-9]+", "0"), "[\\x20\\x09-\\x0D]+", " "))


def line_rows(docs: DataFrame) -> DataFrame:
    """One row for each line that holds a word: doc_id, host, text_hash, pos, line_hash, line_words."""
    text = F.coalesce(F.col("text"), F.lit(""))
    rows = docs.select(F.col("doc_id"), F.col("source").alias("host"), F.xxhash64(text).alias("text_hash"), F.posexplode(F.split(text, "\n")).alias("pos", "line"))
    return rows.where(_holds_word(F.col("line"))).select("doc_id", "host", "text_hash", "pos", F.xxhash64(normalised(F.col("line"))).alias("line_hash"), F.size(words_of(F.col("line"))).alias("line_words"))


def frequent_lines(lines: DataFrame, rules: LineRules) -> DataFrame:
    """host, line_hash, n_docs, keeper of the lines above the limit. Both counts combine before their shuffles."""
    if rules.distinct not in ("documents", "texts"):
        raise ValueError(f"nothing to count by {rules.distinct!r}")
    one = "text_hash" if rules.distinct == "texts" else "doc_id"
    each = lines.groupBy("host", "line_hash", F.col(one).alias("one")).agg(F.min("doc_id").alias("least"))
    counts = each.groupBy("host", "line_hash").agg(F.count(F.lit(1)).alias("n_docs"), F.min("least").alias("keeper"))
    return counts.where(F.col("n_docs") > rules.max_docs_per_host)


def removed_lines(docs: DataFrame, rules: LineRules) -> DataFrame:
    """doc_id, host, text_hash and the places and words of the lines to remove, for documents that have any."""
    lines = line_rows(docs)
    hot = frequent_lines(lines, rules).select(F.col("host").alias("h"), F.col("line_hash").alias("l"), "keeper")
    same = F.col("host").eqNullSafe(F.col("h")) & (F.col("line_hash") == F.col("l"))
    found = lines.join(hot, same & ~F.col("doc_id").eqNullSafe(F.col("keeper")) if rules.keep_first else same)
    out = found.groupBy("doc_id", "host", "text_hash").agg(F.collect_set(F.struct("pos", "line_words")).alias("gone"))
    return out.select("doc_id", "host", "text_hash", F.col("gone.pos").alias("gone_at"), F.aggregate("gone", F.lit(0), lambda a, x: a + x["line_words"]).cast("long").alias("gone_words"))


#: Bytes of removals that may be broadcast, and what a row and a place of them take at most.
BROADCAST_BYTES, ROW_BYTES, PLACE_BYTES = 32 << 20, 128, 8


def _judged(docs: DataFrame, rules: LineRules) -> DataFrame:
    """__row (the row of docs), __facts, __gone (gone_at, gone_words) for each row of docs. The columns of docs travel in one
    struct, so none of their names can clash. Only documents that lose lines are joined; they are counted first, and stay with
    the rows by a broadcast if they are few, so texts are shuffled only when a large part of the corpus loses lines."""
    text = F.coalesce(F.col("__row.text"), F.lit(""))
    rows = docs.select(F.struct(*[F.col(f"`{c}`") for c in docs.columns]).alias("__row"))
    gone = settle(removed_lines(docs, rules).select(F.struct("doc_id", "host", "text_hash").alias("__of"), F.struct("gone_at", "gone_words").alias("__gone")))
    size = gone.agg(F.count(F.lit(1)).alias("n"), F.coalesce(F.sum(F.size("__gone.gone_at")), F.lit(0)).alias("places")).first()
    if size["n"] * ROW_BYTES + size["places"] * PLACE_BYTES <= BROADCAST_BYTES:
        gone = F.broadcast(gone)
    same = F.col("__row.doc_id").eqNullSafe(F.col("__of.doc_id")) & F.col("__row.source").eqNullSafe(F.col("__of.host")) & (F.xxhash64(text) == F.col("__of.text_hash"))
    return rows.join(gone, same, "left").select("__row", "__gone", facts_of(text).alias("__facts"))


def _verdict(rules: LineRules) -> dict[str, Column]:
    n, repeats = F.col("__facts.n_words"), F.col("__facts.n_repeat_words")
    lost = F.coalesce(F.col("__gone.gone_words"), F.lit(0).cast("long"))
    failed = (n < rules.min_words) | (100 * repeats > rules.max_repeat_percent * n)
    depleted = (lost > 0) & (((n - lost) < rules.min_words) | ((n - lost) < rules.min_share * n))
    lines = F.when(F.col("__gone").isNull(), F.lit(0)).otherwise(F.size("__gone.gone_at"))
    return {"base_failed": failed, "kept": ~failed & ~depleted, "removed_lines": lines.cast("long"), "removed_words": lost, "depleted": depleted}


def verdicts(docs: DataFrame, rules: LineRules = LineRules()) -> DataFrame:
    """A row for each row of docs: doc_id, host, its features, lines and words removed, and whether it is kept."""
    verdict = [c.alias(name) for name, c in _verdict(rules).items()]
    return _judged(docs.select("doc_id", "source", "text"), rules).select(F.col("__row.doc_id").alias("doc_id"), F.col("__row.source").alias("host"), "__facts.*", *verdict)


def cleaned(docs: DataFrame, rules: LineRules = LineRules()) -> DataFrame:
    """The rows of docs that are kept, with the columns of docs and without the removed lines. n_chars, if docs has it, is that
    of the text that is left."""

    def rest(lines: Column) -> Column:
        at = F.array_except(F.sequence(F.lit(0), F.size(lines) - 1), F.col("__gone.gone_at"))
        return F.array_join(F.transform(at, lambda i: F.get(lines, i)), "\n")

    rows = _judged(docs, rules).where(_verdict(rules)["kept"])
    after = F.when(F.col("__gone").isNull(), F.col("__row.text")).otherwise(let(F.split("__row.text", "\n"), rest))
    rows = rows.select("__row", after.alias("__text"))
    made = {"text": F.col("__text")}
    if "n_chars" in docs.columns:
        made["n_chars"] = F.length("__text").cast(docs.schema["n_chars"].dataType)
    return rows.select(*[made.get(c, F.col("__row").getField(c)).alias(c) for c in docs.columns])
