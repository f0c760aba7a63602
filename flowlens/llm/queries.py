"""The registered queries of this subpackage: thin digests of what each operator returns."""

from __future__ import annotations

from pyspark.sql import DataFrame, SparkSession
from pyspark.sql import functions as F

from flowlens.llm import ann, chat_format, lang_id, license_scan, mixing, near_dup, packing, quality_rules, sharding, token_counts
from flowlens.llm.common import Scratch, table
from flowlens.llm.oracles import ORACLES  # noqa: F401


def op1_licenses(spark: SparkSession, sf_dir: str) -> DataFrame:
    """Words, base phrases and licence labels of every document. A null text is empty."""
    return license_scan.summary(license_scan.scan_all(table(spark, sf_dir, "documents").select("doc_id", "text")))


def op2_packing(spark: SparkSession, sf_dir: str) -> DataFrame:
    """Pieces of every document with a checksum of their ids. A null text is empty."""
    return packing.digest(packing.pack(table(spark, sf_dir, "documents")))


def op3_sharding(spark: SparkSession, sf_dir: str) -> DataFrame:
    """Shard and slot of every document by the law `rows`. Groups of equal texts may be dealt over several shards."""
    text = F.coalesce(F.col("text"), F.lit("")).cast("binary")
    rows = table(spark, sf_dir, "documents").select("doc_id", "source", (F.octet_length(text) + 8).cast("long").alias("size"), F.crc32(text).alias("text_crc32"))
    made = sharding.assign(rows)
    return made.select("doc_id", "size", "text_crc32", F.lit("rows").alias("law"), "shard", "slot", F.lit(None).cast("int").alias("grown_shard"))


def op4_near_dup(spark: SparkSession, sf_dir: str) -> DataFrame:
    """Class of every document by two-word shingles."""
    return near_dup.classes(table(spark, sf_dir, "documents"), width=2)


def op5_language(spark: SparkSession, sf_dir: str) -> DataFrame:
    """Predicted language of every document; the model learns from the rows that are not held out."""
    docs = table(spark, sf_dir, "documents")
    made = lang_id.with_language(docs.select("doc_id", "text"), lang_id.fit(docs))
    return made.select("doc_id", lang_id.held_out().alias("held_out"), F.col("_lang.lang").alias("lang_pred"), F.col("_lang.score").alias("score"), F.col("_lang.rejected").alias("rejected"))


#: How speakers are marked in the transcripts that op6 parses; a conversation keeps to one style.
STYLES = (("System: ", "User: ", "Assistant: "), ("### Instruction: ", "### Human: ", "### AI: "), ("**Context**: ", "**Customer**: ", "**Support**: "), ("[developer]: ", "[q]: ", "[a]: "))


def transcripts(rows: DataFrame) -> DataFrame:
    """``rows`` (conv_id, turn, role, text) as pieces of raw transcripts: a turn's text begins with its speaker's marker, in one of several styles by conversation,
    but for one turn in five, by hash, which has none. Turns of unknown roles have none either."""
    pick = F.pmod(F.xxhash64("conv_id"), F.lit(len(STYLES)))
    mark = F.lit("")
    for k, own in enumerate(STYLES):
        for role, m in zip(chat_format.ROLES, own, strict=True):
            mark = F.when((pick == k) & (F.lower(F.col("role")) == role), F.lit(m)).otherwise(mark)
    bare = F.pmod(F.xxhash64("turn", "conv_id"), F.lit(5)) == 0
    return rows.select("conv_id", "turn", "role", F.concat(F.when(bare, F.lit("")).otherwise(mark), F.coalesce("text", F.lit(""))).alias("text"))


def taught(conv_id: str = "conv_id"):
    """Conversations that the model of op6 learns from: half of them, by hash."""
    return F.pmod(F.xxhash64(conv_id), F.lit(2)) == 0


def op6_chat_format(spark: SparkSession, sf_dir: str) -> DataFrame:
    """Raw transcripts of all conversations, parsed without their roles by a model of half of them: role of each row's first line, and digest of its part of the rendering."""
    rows = table(spark, sf_dir, "conversations")
    made = chat_format.with_roles(transcripts(rows), chat_format.fit(rows.filter(taught())), raw=True)
    body = F.col("rendered").cast("binary")
    return made.select("conv_id", "turn", "role", "role_pred", "role_unmarked", "begins", (~F.coalesce(taught(), F.lit(False))).alias("held_out"), "n_lines", "n_turns", F.octet_length(body).cast("long").alias("rendered_bytes"), F.crc32(body).alias("rendered_crc32"))


def op7_quality(spark: SparkSession, sf_dir: str) -> DataFrame:
    """Statistics of every document, base verdict, and the verdict of the learned list."""
    docs = table(spark, sf_dir, "documents")
    made = quality_rules.judge(docs.select("doc_id", "text"), quality_rules.rules_for(spark, docs, sf_dir))
    counts = [F.col("_q")[c].alias(c) for c in ("n_words", "word_chars", "n_symbols", "n_dup_lines", "n_repeat_words", "base_failed")]
    return made.select("doc_id", *counts, F.col("_kept").alias("kept"), F.col("_rule").alias("rule"))


def op8_token_counts(spark: SparkSession, sf_dir: str) -> DataFrame:
    """Bytes and tokens of every document. A null text is empty."""
    docs = table(spark, sf_dir, "documents").select("doc_id", "text")
    made = token_counts.with_token_counts(docs)
    size = F.octet_length(F.coalesce(F.col("text"), F.lit("")).cast("binary")).cast("long")
    return made.select("doc_id", size.alias("n_bytes"), "n_tokens", (F.col("n_tokens") > 512).alias("over_limit"))


def op9_mixing(spark: SparkSession, sf_dir: str) -> DataFrame:
    """What the mixture takes of every document."""
    scratch = Scratch(spark)
    slim = scratch.keep(mixing.slim_of(table(spark, sf_dir, "documents")))
    made = mixing.with_copies(slim, mixing.plan_mix(scratch, slim))
    return scratch.settle(made.select("doc_id", "size", "source_size", "target", (F.col("size") * F.col("copies")).alias("taken")))


def op10_neighbours(spark: SparkSession, sf_dir: str) -> DataFrame:
    """The five nearest vectors of every fiftieth."""
    return ann.nearest(table(spark, sf_dir, "embeddings"), lambda i: F.pmod(i, F.lit(50)) == 0, 5)


def pipeline(spark: SparkSession, sf_dir: str) -> DataFrame:
    """All stages of corpus_pipeline over all documents."""
    import corpus_pipeline

    return corpus_pipeline.run(spark, sf_dir)


QUERIES = {
    f.__name__: f
    for f in (op1_licenses, op2_packing, op3_sharding, op4_near_dup, op5_language, op6_chat_format, op7_quality, op8_token_counts, op9_mixing, op10_neighbours, pipeline)
}
