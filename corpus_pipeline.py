"""The corpus pipeline: language, quality, near duplicates, personal data, packing."""

from __future__ import annotations

import uuid

from pyspark.sql import DataFrame, SparkSession
from pyspark.sql import functions as F

from veragg.llm import language_id, near_copies, packing, pseudonyms, quality_rules
from veragg.llm.common import documents, ensure_checkpoint_dir
from veragg.llm.queries import BYTE_BPE, KEY, tokenizer_file


def identify_language(spark: SparkSession, docs: DataFrame, sf_dir: str) -> DataFrame:
    """Documents without a language that the classifier knows go. Null texts and texts without a letter go; without a labelled row
    all go. Rows without an id or label are judged by their text; repeated rows share their lot; other columns pass unchanged."""
    model = language_id.learn(docs.where(~language_id.held_out(F.col("doc_id"))))
    return language_id.identified(docs, model)


def apply_quality_rules(spark: SparkSession, docs: DataFrame, sf_dir: str) -> DataFrame:
    """Lines that too many documents of a host carry go, and so do documents that fail the rules or are depleted. As copies are
    still there, different texts are counted and the first document keeps its lines. Null texts are empty and go; a null source
    is a host of its own; repeated rows share their lot; other columns pass unchanged, whatever their names."""
    return quality_rules.cleaned(docs, quality_rules.WITH_COPIES)


def drop_near_duplicates(spark: SparkSession, docs: DataFrame, sf_dir: str) -> DataFrame:
    """Documents whose five-word shingles are at least 0.8 similar to those of one that stays, of smaller id, go. Null, empty and
    wordless texts are copies of each other; of repeated rows with one id one stays; rows without an id stay; other columns
    pass unchanged."""
    return near_copies.representatives(docs)


def hide_personal_data(spark: SparkSession, docs: DataFrame, sf_dir: str) -> DataFrame:
    """Personal numbers, dates and mail addresses become pseudonyms. Null stays null and empty empty; every row stays; other columns
    pass unchanged."""
    return pseudonyms.pseudonymised(docs, KEY)


def pack(spark: SparkSession, docs: DataFrame, sf_dir: str) -> DataFrame:
    """Token pieces of power-of-two length, each a sequence of its own. Null and empty texts have the end token only; repeated rows
    and rows without an id are packed each for itself."""
    return packing.packed(docs, tokenizer_file(BYTE_BPE))


STAGES = [
    ("language_id", identify_language),
    ("quality_rules", apply_quality_rules),
    ("near_duplicates", drop_near_duplicates),
    ("personal_data", hide_personal_data),
    ("packing", pack),
]

#: Trained, sketched and tokenized stages have no SQL; the tests hold each stage against a plain version.
ORACLE_SQL = None


def _exists(spark: SparkSession, path: str) -> bool:
    at = spark._jvm.org.apache.hadoop.fs.Path(path)
    return at.getFileSystem(spark._jsc.hadoopConfiguration()).exists(at)


def _remove(spark: SparkSession, path: str) -> None:
    at = spark._jvm.org.apache.hadoop.fs.Path(path)
    at.getFileSystem(spark._jsc.hadoopConfiguration()).delete(at, True)


def run(spark: SparkSession, sf_dir: str, run_id: str | None = None) -> DataFrame:
    """The stages applied to documents; each result is written as Parquet to the shared folder and read again. A run that is given
    a run_id and failed goes on, under the same run_id, after the last stage that it finished. What a stage read is removed once
    its own result is there."""
    ensure_checkpoint_dir(spark)
    shared = f"{spark.sparkContext._jsc.sc().getCheckpointDir().get().rsplit('/', 1)[0]}/pipeline-{run_id or uuid.uuid4().hex}"
    folders = [f"{shared}/{i}-{name}" for i, (name, _) in enumerate(STAGES)]
    done = max((i for i, f in enumerate(folders) if _exists(spark, f"{f}/_SUCCESS")), default=-1)
    docs = documents(spark, sf_dir) if done < 0 else spark.read.parquet(folders[done])
    for i, (_, stage) in list(enumerate(STAGES))[done + 1 :]:
        stage(spark, docs, sf_dir).write.mode("overwrite").parquet(folders[i])
        docs = spark.read.parquet(folders[i])
        if i:
            _remove(spark, folders[i - 1])
    return docs
