"""Token counts with the whole-token shortcut (see ``token_cache``)."""

from __future__ import annotations

import pandas as pd
from pyspark.sql import DataFrame
from pyspark.sql import functions as F

from flowlens.llm.common import ship
from flowlens.llm.token_cache import default_path, prove


def with_token_counts(docs: DataFrame, path: str | None = None, text: str = "text", name: str = "n_tokens") -> DataFrame:
    """``docs`` with the number of tokens of ``text`` under the tokenizer file ``path``; special strings in a text count as the library's default has them.

    Null and empty texts have 0 tokens; texts of any length count whole; repeated rows count alike; an empty table gives no rows. A column ``name`` is
    replaced. The path must exist on the driver, where the proofs are made, and on every executor; by default each asks its own installation.
    """
    spark = docs.sparkSession
    ship(spark)
    proof = spark.sparkContext.broadcast(prove(path or default_path()))  # as large as the vocabulary

    @F.pandas_udf("long")
    def count(texts: pd.Series) -> pd.Series:
        from flowlens.llm.token_cache import Tokens, default_path

        tokens = Tokens.of(path or default_path(), proof.value)
        return pd.Series([tokens.count(t) for t in texts], dtype="int64")

    return docs.withColumn(name, count(F.col(text)))


def shortcut_share(docs: DataFrame, path: str | None = None, text: str = "text") -> DataFrame:
    """One row: texts, tokens, pre-tokens, and those of them that the shortcut counted. 0 pre-tokens are counted for a text that is left to the library."""
    spark = docs.sparkSession
    ship(spark)
    proof = spark.sparkContext.broadcast(prove(path or default_path()))

    @F.pandas_udf("n long, pieces long, hits long")
    def count(texts: pd.Series) -> pd.DataFrame:
        from flowlens.llm.token_cache import Tokens, default_path

        tokens = Tokens.of(path or default_path(), proof.value)
        return pd.DataFrame([tokens.counted(t) for t in texts], columns=["n", "pieces", "hits"])

    c = docs.select(count(F.col(text)).alias("c"))
    return c.agg(F.count(F.lit(1)).alias("n_texts"), F.sum("c.n").alias("n_tokens"), F.sum("c.pieces").alias("n_pieces"), F.sum("c.hits").alias("n_whole"))
