"""From raw documents to packed training sequences, in five stages; each works on all that its predecessor kept."""

from __future__ import annotations

from pyspark.sql import DataFrame, SparkSession

from flowlens.llm import lang_id, mixing, near_dup, packing, quality_rules
from flowlens.llm.common import Scratch


def quality(spark: SparkSession, docs: DataFrame, sf_dir: str) -> DataFrame:
    """Documents that the learned decision list and the base rules pass. Null, empty and short texts (under 20 words) go; very long ones count whole;
    repeated rows share a verdict; without labels only the base rules hold; an empty table gives no rows."""
    rules = quality_rules.rules_for(spark, docs, sf_dir)
    return quality_rules.judge(docs, rules).filter("_kept").select(docs.columns)


def language(spark: SparkSession, docs: DataFrame, sf_dir: str) -> DataFrame:
    """Documents that lie near a language; `lang` stays as it was given, null or not. Null, empty and letterless texts go, and texts far from all that
    was learned; without any labelled text nothing can be near, so only letterless texts go. Repeated rows share a verdict."""
    model = lang_id.fit(docs)
    if not model.langs:
        return docs.filter(docs["text"].rlike(r"\p{L}"))
    return lang_id.with_language(docs, model).filter("not _lang.rejected").select(docs.columns)


def dedup(spark: SparkSession, docs: DataFrame, sf_dir: str) -> DataFrame:
    """One document of each class of near-duplicates by five-word shingles: the smallest id. Texts without words, and rows without id, stay; of rows with
    one id one stays for each different text; an empty table gives no rows."""
    return near_dup.keep_one(docs, width=5)


def mixture(spark: SparkSession, docs: DataFrame, sf_dir: str) -> DataFrame:
    """Each document as often as the mixture takes it: 0, 1 or 2 times. Equal rows go together; a null source is one of its own; a source without words
    is left out; an empty table gives no rows."""
    return mixing.mix(docs)


def packed(spark: SparkSession, docs: DataFrame, sf_dir: str) -> DataFrame:
    """Training sequences with a checksum of their ids; ``packing.pack`` has the ids, ``packing.write_buckets`` the files. A text without words is its end id;
    repeated rows are packed each; an empty table gives no rows."""
    return packing.digest(packing.pack(docs))


STAGES = [("quality", quality), ("language", language), ("dedup", dedup), ("mixture", mixture), ("packed", packed)]

#: Learned stages and tokenizer ids can't be expressed in SQL; tests/llm hold the rows against a brute-force version.
ORACLE_SQL = None


def run(spark: SparkSession, sf_dir: str) -> DataFrame:
    """All stages over ``documents``, each but the last written to the shared folder and reread; a stage's table goes once the next one is written."""
    scratch = Scratch(spark)
    docs = spark.read.parquet(f"{sf_dir}/documents.parquet")
    for _, stage in STAGES[:-1]:
        before, docs = docs, scratch.keep(stage(spark, docs, sf_dir))
        scratch.drop(before)
    return STAGES[-1][1](spark, docs, sf_dir)
