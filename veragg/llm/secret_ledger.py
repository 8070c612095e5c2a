"""Secret scans with an incremental ledger of blobs.

Every version of a text is addressed by the SHA-256 of its bytes. The ledger has a row for each scan of a blob: the rules at
their versions that were run, and what they found. A scan collapses equal blobs first, skips the pairs of blob and rule
version that the ledger holds, and runs the other rules on one copy of each blob; findings, old and new, are joined back to
all paths that hold the blob. Everything runs in DataFrame expressions.

Defined cases. A null text is an empty text. Rows that repeat a path are paths of their own. A blob without findings has an
empty list. Places are code points, end exclusive. A ledger row without rules counts for nothing; findings of a rule version
that is not asked for any more are left out. A missing ledger is an empty one. Columns other than those named are not looked at.
"""

from __future__ import annotations

from dataclasses import dataclass

from pyspark.sql import Column, DataFrame, SparkSession, Window
from pyspark.sql import functions as F

from .common import match_lengths

SPANS = "array<struct<start:int,rank:int,end:int,kind:string>>"
#: rule: the rule@version that found the span.
LEDGER = "blob binary, rules array<string>, found array<struct<start:int,end:int,rule:string>>"


@dataclass(frozen=True)
class Rule:
    """group and least: the part of a match that must have so many characters, or the match is dropped."""

    kind: str
    pattern: str
    least: int
    group: int = 0
    version: int = 1

    @property
    def name(self) -> str:
        return f"{self.kind}@{self.version}"


# Kinds, patterns and least lengths, in the order in which equal starts are listed.
RULES: tuple[Rule, ...] = (
    Rule("assign", "(?i)(password|passwd|secret|token|api_?key)[\"']?\\x20*[:=]\\x20*[\"']?([A-Za-z0-9+/_.=-]+)", 8, 2),
    Rule("access", "AKIA[A-Z0-9]+", 16),
    Rule("hex", "[0-9a-f]+", 32),
    Rule("private_key", "-----BEGIN [A-Z ]*PRIVATE KEY-----", 1),
    Rule("web_token", "eyJ[A-Za-z0-9_-]+\\.[A-Za-z0-9_-]+\\.[A-Za-z0-9_-]+", 20),
    Rule("host_token", "(?:gh[pousr]_|xox[abprs]-|glpat-|sk_live_)[A-Za-z0-9_-]+", 20),
    Rule("cloud_key", "AIza[0-9A-Za-z_-]+", 39),
)

#: Equal to the pattern after its drop of short matches, since runs are maximal: a long run is found without listing short ones.
_LONG_RUNS = {"hex": "[0-9a-f]{32,}"}


def blob_of(text: Column) -> Column:
    return F.unhex(F.sha2(F.coalesce(text, F.lit("")).cast("binary"), 256))


def ledger_at(spark: SparkSession, path: str) -> DataFrame:
    """The ledger that is kept at a path; an empty one where there is none yet."""
    jvm = spark._jvm
    at = jvm.org.apache.hadoop.fs.Path(path)
    if at.getFileSystem(spark._jsc.hadoopConfiguration()).exists(at):
        return spark.read.schema(LEDGER).parquet(path)
    return spark.createDataFrame([], LEDGER)


def distinct_blobs(versions: DataFrame) -> DataFrame:
    """blob, text: one row for each distinct text. Copies combine before the shuffle, and the shuffle is by blob alone, so that the
    join with the ledger needs none of its own."""
    text = F.coalesce(F.col("text"), F.lit(""))
    return versions.select(blob_of(text).alias("blob"), text.alias("text")).groupBy("blob").agg(F.first("text").alias("text"))


def unseen(versions: DataFrame, ledger: DataFrame, rules: tuple[Rule, ...] = RULES) -> DataFrame:
    """blob, text, todo: the distinct blobs of versions (text) that have pairs the ledger lacks. todo: rule names. Of the
    ledger only the blobs and rules are read, one row for each blob."""
    every = F.array(*[F.lit(r.name) for r in rules])
    seen = ledger.groupBy(F.col("blob").alias("__b")).agg(F.array_distinct(F.flatten(F.collect_list("rules"))).alias("seen"))
    rows = distinct_blobs(versions).join(seen, F.col("blob") == F.col("__b"), "left")
    rows = rows.withColumn("todo", F.when(F.col("seen").isNull(), every).otherwise(F.array_except(every, "seen")))
    return rows.where(F.size("todo") > 0).select("blob", "text", "todo")


def _ranked(rank: int):
    return lambda x, i: F.struct(F.lit(rank).alias("rank"), i.alias("nth"), x["gap"].alias("gap"), x["size"].alias("size"), x["part"].alias("part"))


def scan(versions: DataFrame, ledger: DataFrame, rules: tuple[Rule, ...] = RULES) -> DataFrame:
    """blob, start, end, rule: the findings of the unseen pairs."""
    rows = unseen(versions, ledger, rules)
    parts = []
    for rank, rule in enumerate(rules):
        lengths = match_lengths(F.col("text"), _LONG_RUNS.get(rule.kind, rule.pattern), rule.group)
        ranked = F.transform(lengths, _ranked(rank))
        none = F.array().cast("array<struct<rank:int,nth:int,gap:int,size:int,part:int>>")
        parts.append(F.when(F.array_contains("todo", rule.name), ranked).otherwise(none))
    matches = rows.select("blob", F.explode(F.concat(*parts)).alias("m")).select("blob", "m.*")
    upto = Window.partitionBy("blob", "rank").orderBy("nth").rowsBetween(Window.unboundedPreceding, 0)
    placed = matches.withColumn("end", F.sum(F.col("gap") + F.col("size")).over(upto).cast("int"))
    least, names = F.array(*[F.lit(r.least) for r in rules]), F.array(*[F.lit(r.name) for r in rules])
    good = placed.where(F.col("part") >= F.get(least, F.col("rank")))
    return good.select("blob", (F.col("end") - F.col("size")).alias("start"), "end", F.get(names, F.col("rank")).alias("rule"))


def increment(versions: DataFrame, ledger: DataFrame, rules: tuple[Rule, ...] = RULES) -> DataFrame:
    """The rows to append to the ledger after a scan of versions: each blob that had unseen pairs, the rules run on it, and
    what they found."""
    todo = unseen(versions, ledger, rules).select("blob", F.col("todo").alias("rules"))
    found = scan(versions, ledger, rules).groupBy(F.col("blob").alias("__b")).agg(F.sort_array(F.collect_list(F.struct("start", "end", "rule"))).alias("found"))
    none = F.array().cast("array<struct<start:int,end:int,rule:string>>")
    return todo.join(found, F.col("blob") == F.col("__b"), "left").select("blob", "rules", F.coalesce("found", none).alias("found"))


def findings(versions: DataFrame, ledger: DataFrame, rules: tuple[Rule, ...] = RULES) -> DataFrame:
    """blob, spans (by start, then rule order) of every blob with findings: those of this scan and those that the ledger holds."""
    names, kinds = F.array(*[F.lit(r.name) for r in rules]), F.array(*[F.lit(r.kind) for r in rules])
    held = ledger.select("blob", F.explode("found").alias("s")).select("blob", "s.start", "s.end", "s.rule")
    rows = scan(versions, ledger, rules).unionByName(held).withColumn("rank", (F.array_position(names, F.col("rule")) - 1).cast("int")).where("rank >= 0")
    span = F.struct("start", "rank", "end", F.get(kinds, F.col("rank")).alias("kind"))
    return rows.groupBy("blob").agg(F.sort_array(F.collect_set(span)).alias("spans"))


def to_paths(paths: DataFrame, found: DataFrame, salts: int = 32) -> DataFrame:
    """paths (with a column blob) and spans, empty where the blob has none. Only blobs with findings travel; each goes to
    every salt, so a blob that a third of all paths hold is not one task's work."""
    hits = found.select(F.col("blob").alias("__blob"), F.col("spans").alias("__spans"), F.explode(F.sequence(F.lit(0), F.lit(salts - 1))).alias("__salt_of"))
    salted = paths.withColumn("__salt", F.pmod(F.xxhash64(*[c for c in paths.columns if c != "blob"], F.lit("path")), F.lit(salts)).cast("int"))
    rows = salted.join(hits, (F.col("blob") == F.col("__blob")) & (F.col("__salt") == F.col("__salt_of")), "left")
    return rows.withColumn("spans", F.coalesce("__spans", F.array().cast(SPANS))).drop("__blob", "__spans", "__salt", "__salt_of")


def span_text(spans: Column) -> Column:
    return F.array_join(F.transform(spans, lambda s: F.concat_ws(":", s["kind"], s["start"].cast("string"), s["end"].cast("string"))), ",")
