"""Packing by power-of-two decomposition.

A document's tokens, with its end token, are cut into whole windows and then into pieces whose lengths are the powers of two
in the rest. Pieces of equal length share a bucket, in which they are numbered without gaps; each piece is a sequence of its own
of exactly that length, so nothing is padded and no sequence crosses documents. Batches for training are runs of a bucket, so
that all sequences of a batch are equally long.

Each document is cut by itself. The pieces are written once; numbering them takes counts by bucket and split of that table
only, and a running sum over these.

Defined cases. Null and empty texts have the end token only. Repeated rows are packed each for itself. Sequence ids are
unique in the result. Texts that spell a special token are encoded by the reference library, which maps it to its id. Columns
other than doc_id and text are not looked at.
"""

from __future__ import annotations

import json
import zlib
from collections.abc import Iterator

import numpy as np
import pyarrow as pa
from pyspark.sql import DataFrame, Window
from pyspark.sql import functions as F

from .common import ensure_checkpoint_dir, tidy

WINDOW, END = 1024, 0
BATCH_CHARS = 1 << 20


class Encoder:
    """Ids of a byte-level BPE tokenizer file. The merges are those of the file, run by a faster library; the library that the
    file is written for encodes texts that hold a special token."""

    def __init__(self, path: str) -> None:
        import tiktoken
        from tokenizers import Tokenizer

        self.exact = Tokenizer.from_file(path)
        with open(path, encoding="utf-8") as f:
            spec = json.load(f)
        cut = spec["pre_tokenizer"]
        if spec["normalizer"] is not None or cut["type"] != "ByteLevel" or cut["add_prefix_space"] or not cut.get("use_regex", True) or spec["model"]["type"] != "BPE" or spec["model"].get("ignore_merges"):
            raise ValueError("only byte-level BPE files without normalisation that cut by the usual pattern are supported")
        self.special = [t["content"] for t in spec["added_tokens"]]
        byte_of = _byte_letters()
        ranks = {bytes(byte_of[c] for c in piece): rank for piece, rank in spec["model"]["vocab"].items() if piece not in self.special}
        self.fast = tiktoken.Encoding("file", pat_str=PATTERN, mergeable_ranks=ranks, special_tokens={})

    def ids(self, text: str) -> list[int]:
        if any(s in text for s in self.special):
            return self.exact.encode(text, add_special_tokens=False).ids
        return self.fast.encode_ordinary(text)


# Fixed value: the pattern that cuts a text into the stretches within which a byte-level BPE merges.
PATTERN = r"'s|'t|'re|'ve|'m|'ll|'d| ?\p{L}+| ?\p{N}+| ?[^\s\p{L}\p{N}]+|\s+(?!\S)|\s+"


def _byte_letters() -> dict[str, int]:
    """Byte-level BPE writes bytes as letters: printable ones as themselves, the others from code point 256 on."""
    plain = [*range(0x21, 0x7F), *range(0xA1, 0xAD), *range(0xAE, 0x100)]
    rest = [b for b in range(256) if b not in set(plain)]
    return {chr(b): b for b in plain} | {chr(256 + i): b for i, b in enumerate(rest)}


def lengths(n: int, window: int = WINDOW) -> list[int]:
    """Whole windows, then the powers of two in the rest, the largest first. window is a power of two."""
    whole, rest = divmod(n, window)
    return [window] * whole + [1 << b for b in range(window.bit_length() - 1, -1, -1) if rest >> b & 1]


def pieces(docs: DataFrame, tokenizer_path: str, window: int = WINDOW, with_ids: bool = False) -> DataFrame:
    """doc_id and the pieces of each row of docs (text), with their ids if asked for."""
    if window & (window - 1):
        raise ValueError("window must be a power of two")
    id_type = docs.schema["doc_id"].dataType.simpleString()
    named = "start long, length long, ids_crc32 long, doc_tokens long" + (", ids array<int>" if with_ids else "")

    def run(batches: Iterator[pa.RecordBatch]) -> Iterator[pa.RecordBatch]:
        encoder = Encoder(tokenizer_path)
        for batch in batches:
            ids, texts = batch.column("doc_id"), batch.column("text")
            at = 0
            while at < batch.num_rows:
                row, starts, sizes, crcs, totals, kept, chars = [], [], [], [], [], [], 0
                while at < batch.num_rows and chars < BATCH_CHARS:
                    text = texts[at].as_py() or ""
                    tokens = np.array([*encoder.ids(text), END], "<u4")
                    begin = 0
                    for n in lengths(len(tokens), window):
                        part = tokens[begin : begin + n]
                        row.append(at)
                        starts.append(begin)
                        sizes.append(n)
                        crcs.append(zlib.crc32(part.tobytes()))
                        totals.append(len(tokens))
                        if with_ids:
                            kept.append(part.astype(np.int32))
                        begin += n
                    chars += len(text)
                    at += 1
                columns = [ids.take(pa.array(row, pa.int64())), pa.array(starts, pa.int64()), pa.array(sizes, pa.int64()), pa.array(crcs, pa.int64()), pa.array(totals, pa.int64())]
                names = ["doc_id", "start", "length", "ids_crc32", "doc_tokens"]
                if with_ids:
                    columns.append(pa.array(kept, pa.list_(pa.int32())))
                    names.append("ids")
                yield pa.RecordBatch.from_arrays(columns, names)

    return docs.select("doc_id", "text").mapInArrow(tidy(run), f"doc_id {id_type}, {named}")


#: Bits of a sequence id below its bucket.
PLACE_BITS = 40


def numbered(rows: DataFrame) -> DataFrame:
    """Pieces (length) with bucket (the power of two) and place, gapless from 0 in each bucket. The pieces are cut off from what
    made them, so both passes over them see the same rows in the same splits."""
    ensure_checkpoint_dir(rows.sparkSession)
    kept = rows.withColumns({"bucket": (F.bit_count(F.col("length") - 1)).cast("int"), "__split": F.spark_partition_id(), "__nth": F.monotonically_increasing_id()}).checkpoint()
    counts = kept.groupBy("bucket", "__split").agg(F.count(F.lit(1)).alias("n"))
    before = Window.partitionBy("bucket").orderBy("__split").rowsBetween(Window.unboundedPreceding, -1)
    first = counts.select(F.col("bucket").alias("__b"), F.col("__split").alias("__s"), F.coalesce(F.sum("n").over(before), F.lit(0)).alias("__first"))
    own = F.row_number().over(Window.partitionBy("bucket", "__split").orderBy("__nth")) - 1
    both = kept.withColumn("__own", own).join(first, (F.col("bucket") == F.col("__b")) & (F.col("__split") == F.col("__s")))
    return both.withColumn("place", F.col("__first") + F.col("__own")).drop("__split", "__nth", "__own", "__b", "__s", "__first")


def packed(docs: DataFrame, tokenizer_path: str, window: int = WINDOW, with_ids: bool = False) -> DataFrame:
    """The pieces with sequence_id and offset, bucket and place: each piece fills a sequence of its length from offset 0. The
    bucket and the place make the sequence id."""
    rows = numbered(pieces(docs, tokenizer_path, window, with_ids))
    rows = rows.withColumns({"sequence_id": F.call_function("shiftleft", F.col("bucket").cast("long"), F.lit(PLACE_BITS)) + F.col("place"), "offset": F.lit(0).cast("long")})
    return rows.select(*[c for c in rows.columns if c not in ("bucket", "place")], "bucket", "place")


def batched(rows: DataFrame, tokens: int = 1 << 16) -> DataFrame:
    """packed with batch: sequences of one bucket, so of equal length, that hold about `tokens` together; all batches of a bucket
    but its last are full. Follows from the place alone."""
    each = F.greatest(F.lit(1), F.lit(tokens) / F.col("length")).cast("long")
    return rows.withColumn("batch", F.concat_ws("-", F.col("length").cast("string"), F.floor(F.col("place") / each).cast("string")))
