"""Canonical exact digests of documents.

A text is brought to compatibility composition (Unicode NFKC) and full case folding by the ICU library in Spark's JVM, its
blanks are folded, and two chained xxHash64 values make a wide digest. Texts of equal digest are compared byte by byte:
should two canonical texts ever share a digest, each gets a digest of its own.

Defined cases. A null text is an empty text. Null and repeated ids are documents of their own, ordered by id, nulls first,
then by the text. The document after the last is the first; a lone document follows itself; an empty table has no rows. Columns
other than the id and the text are not looked at.
"""

from __future__ import annotations

import math

from pyspark.sql import Column, DataFrame, Window
from pyspark.sql import functions as F

from .common import ensure_checkpoint_dir, settle, shuffle_partitions


def canonical(text: Column) -> Column:
    """NFKC, case folding, NFKC again (folding can undo it), one space for each run of white space, none around."""
    def compose(c: Column) -> Column:
        return F.reflect(F.lit("com.ibm.icu.text.Normalizer"), F.lit("compose"), c, F.lit(True))

    folded = F.reflect(F.lit("com.ibm.icu.lang.UCharacter"), F.lit("foldCase"), compose(F.coalesce(text, F.lit(""))), F.lit(True))
    return F.trim(F.regexp_replace(compose(folded), "[\\s\\p{Z}\\x{85}]+", " "))


def digest(canon: Column) -> Column:
    """128 bits: xxHash64 under two seeds, the second one chained from a constant."""
    return F.lower(F.concat(F.lpad(F.hex(F.xxhash64(canon)), 16, "0"), F.lpad(F.hex(F.xxhash64(F.lit("second seed"), canon)), 16, "0")))


def colliding(canon: DataFrame, more: DataFrame | None = None) -> DataFrame:
    """digest, bytes_digest, nth of canonical texts that share a digest with a different text; nth counts from 0 in the order
    of bytes_digest. canon: digest, canon. Grouping by both compares the bytes and combines copies before the one shuffle of
    texts; after it a text is named by the SHA-256 of its bytes. more: such names (digest, bytes_digest) of texts that are not
    of the corpus but get fingerprints beside its own."""
    texts = canon.groupBy("digest", "canon").agg(F.count(F.lit(1)).alias("copies"))
    light = texts.select("digest", F.unhex(F.sha2("canon", 256)).alias("bytes_digest"))
    if more is not None:
        light = light.unionByName(more.select("digest", "bytes_digest"))
    # Names of one digest combine before the shuffle; a digest has one but for collisions.
    kinds = light.groupBy("digest").agg(F.sort_array(F.collect_set("bytes_digest")).alias("names")).where(F.size("names") > 1)
    return kinds.select("digest", F.posexplode("names").alias("nth", "bytes_digest"))


def fingerprints(docs: DataFrame, id_col: str = "doc_id", text_col: str = "text") -> DataFrame:
    """id_col, fingerprint: equal for documents of equal canonical bytes, and for these only."""
    rows = docs.select(F.col(id_col), canonical(F.col(text_col)).alias("canon"))
    rows = rows.select(id_col, "canon", digest(F.col("canon")).alias("digest"))
    light = rows.select(id_col, "digest", F.unhex(F.sha2("canon", 256)).alias("bytes_digest"))
    return named(light, colliding(rows.select("digest", "canon"))).select(id_col, "fingerprint")


#: Names of colliding texts that may be broadcast, at some 100 bytes each.
BROADCAST_ROWS = 200_000


def named(rows: DataFrame, rivals: DataFrame, digest: str = "digest", bytes_digest: str = "bytes_digest", into: str = "fingerprint") -> DataFrame:
    """rows (digest, bytes_digest, ...) with fingerprint: the digest, and its nth where texts collide. Rivals are next to none;
    they are counted, and only if there are many the join shuffles, dealt evenly first, so that AQE may split a digest that a
    large part of all rows share."""
    r = rivals.select(F.col("digest").alias("__r_digest"), F.col("bytes_digest").alias("__r_bytes"), F.col("nth").alias("__nth"))
    r = F.broadcast(r) if r.count() <= BROADCAST_ROWS else r.repartition(shuffle_partitions(rows.sparkSession))
    out = rows.join(r, (F.col(digest) == F.col("__r_digest")) & (F.col(bytes_digest) == F.col("__r_bytes")), "left")
    name = F.when(F.coalesce("__nth", F.lit(0)) == 0, F.col(digest)).otherwise(F.concat_ws("-", digest, F.col("__nth").cast("string")))
    return out.withColumn(into, name).drop("__r_digest", "__r_bytes", "__nth")


#: Ranges of ids at most, and ids for each range that are looked at to choose its bounds.
RANGES, LOOKED_AT = 65_536, 32


def _bounds(docs: DataFrame, rows_each: int) -> list[int]:
    """Ids that cut the table into ranges of about rows_each rows, or into RANGES where that is fewer. The bounds only balance the
    work: they come from a sample of LOOKED_AT ids for each range, two million at most, drawn by a hash; every row is in a range."""
    n = docs.count()
    parts = min(RANGES, max(1, math.ceil(n / rows_each)))
    if parts == 1:
        return []
    share = min(1 << 30, (LOOKED_AT * parts << 30) // n + 1)
    some = docs.where(F.pmod(F.xxhash64("doc_id", F.lit("bounds")), F.lit(1 << 30)) < share)
    found = some.agg(F.percentile_approx("doc_id", [i / parts for i in range(1, parts)], 16 * parts).alias("at")).first()["at"]
    return sorted(set(found or []))


def _range_of(doc_id: Column, bounds: list[int]) -> Column:
    """How many bounds are at most doc_id, found in two steps of about the root of their number."""
    if not bounds:
        return F.lit(0)
    step = max(1, math.isqrt(len(bounds)))
    coarse, fine = F.lit(bounds[step - 1 :: step]), F.lit(bounds)
    first = F.size(F.filter(coarse, lambda b: b <= doc_id))
    rest = F.size(F.filter(F.slice(fine, first * step + 1, F.lit(step)), lambda b: b <= doc_id))
    return F.when(doc_id.isNull(), 0).otherwise(first * step + rest)


def with_next(docs: DataFrame, rows_each: int = 2048, carry: tuple[str, ...] = ()) -> DataFrame:
    """doc_id, text, next_text, in ascending doc_id, the last followed by the first; with carry also these columns of docs and, as
    next_*, of the next document. The table is cut into ranges of ids; the first document of each range is also dealt to the
    range before it, as its end, so a window over one range suffices and texts are shuffled once."""
    text = F.coalesce(F.col("text"), F.lit(""))
    bounds = _bounds(docs.select("doc_id"), rows_each)
    keyed = docs.select("doc_id", text.alias("text"), *carry, _range_of(F.col("doc_id"), bounds).alias("part"), F.xxhash64(text).alias("tie"))
    order = F.struct(F.col("doc_id").isNotNull().alias("known"), "doc_id", "tie")
    firsts = keyed.groupBy("part").agg(F.min(order).alias("first")).orderBy("part").collect()
    # One row a range, 65,536 at most: small enough for every executor.
    ends = [(r["part"], firsts[i - 1]["part"], r["first"]["doc_id"], r["first"]["tie"]) for i, r in enumerate(firsts)]
    known = F.broadcast(docs.sparkSession.createDataFrame(ends, "p int, prior int, first_id long, first_tie long"))
    rows = keyed.join(known, (F.col("part") == F.col("p")) & F.col("doc_id").eqNullSafe(F.col("first_id")) & (F.col("tie") == F.col("first_tie")), "left")
    own = F.struct(F.col("part").alias("part"), F.lit(0).alias("end"))
    places = F.when(F.col("prior").isNull(), F.array(own)).otherwise(F.array(own, F.struct(F.col("prior").alias("part"), F.lit(1).alias("end"))))
    rows = rows.select("doc_id", "text", *carry, "tie", F.explode(places).alias("place")).select("doc_id", "text", *carry, "tie", "place.part", "place.end")
    w = Window.partitionBy("part").orderBy("end", F.col("doc_id").asc_nulls_first(), "tie")
    rows = rows.withColumns({f"next_{c}": F.lead(c).over(w) for c in ("text", *carry)})
    return rows.where("end = 0").select("doc_id", "text", "next_text", *carry, *[f"next_{c}" for c in carry])


def edited_pairs(docs: DataFrame) -> DataFrame:
    """Per document its fingerprint, that of its text whose second half is replaced by the start of the next document, and
    the likeness of both, and of the next document's: 1.0 for equal canonical bytes, else 0.0."""
    n, half = F.length("text"), F.floor(F.length("text") / 2).cast("int")
    canon = docs.select("doc_id", "text", canonical(F.col("text")).alias("canon"))
    # Digests travel as bytes, half as long as in hex.
    wide = lambda c: F.unhex(digest(F.col(c)))
    rows = with_next(canon.select("doc_id", "text", wide("canon").alias("digest"), F.unhex(F.sha2("canon", 256)).alias("bytes_digest")), carry=("digest", "bytes_digest"))
    rows = rows.withColumn("edited", F.concat(F.substring("text", F.lit(1), n - half), F.substring("next_text", F.lit(1), half)))
    same_next = (F.col("digest") == F.col("next_digest")) & (F.col("bytes_digest") == F.col("next_bytes_digest"))
    rows = rows.select(
        "doc_id", n.cast("long").alias("n_chars"), F.unhex(F.sha2(F.col("edited").cast("binary"), 256)).alias("edited_sha256"), "digest", "bytes_digest",
        same_next.alias("near_next"), canonical(F.col("edited")).alias("edited_canon"),
    )
    names = [wide("edited_canon").alias("edited_digest"), F.unhex(F.sha2("edited_canon", 256)).alias("edited_bytes")]
    ensure_checkpoint_dir(docs.sparkSession)
    rows = rows.select("doc_id", "n_chars", "edited_sha256", "digest", "bytes_digest", "near_next", *names).checkpoint()
    edited = rows.select(F.col("edited_digest").alias("digest"), F.col("edited_bytes").alias("bytes_digest"))
    rivals = settle(colliding(canon.select(wide("canon").alias("digest"), "canon"), edited))
    in_hex = lambda c: F.lower(F.hex(c))
    rivals = rivals.withColumn("digest", in_hex("digest"))
    said = rows.withColumns({c: in_hex(c) for c in ("edited_sha256", "digest", "edited_digest")})
    out = named(named(said, rivals), rivals, "edited_digest", "edited_bytes", "edited_fingerprint")
    same = (F.col("digest") == F.col("edited_digest")) & (F.col("bytes_digest") == F.col("edited_bytes"))
    return out.select("doc_id", "n_chars", "edited_sha256", "fingerprint", "edited_fingerprint", same.cast("double").alias("near_edited"), F.col("near_next").cast("double").alias("near_next"))
