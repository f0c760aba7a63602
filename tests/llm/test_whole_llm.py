"""Operators and stages do the whole job: each against a plain version that leaves nothing out."""

import sys
from pathlib import Path

from pyspark.sql import functions as F

sys.path.insert(0, str(Path(__file__).resolve().parents[1]))
from conftest import SF  # noqa: E402


def kept_ids(rows, width):
    """The smallest id of each class of texts whose sets of ``width`` words have similarity 0.8, by all pairs."""
    sets = {}
    for i, t in rows:
        w = (t or "").lower().split()
        sets[i] = {tuple(w[k : k + width]) for k in range(max(1, len(w) - width + 1))} if w else set()
    root = {i: i for i in sets}

    def find(x):
        while root[x] != x:
            x = root[x]
        return x

    for a in sorted(sets):
        for b in sorted(sets):
            if a < b and sets[a] and sets[b] and 5 * len(sets[a] & sets[b]) >= 4 * len(sets[a] | sets[b]):
                x, y = sorted((find(a), find(b)))
                root[y] = x
    return {i for i in sets if find(i) == i}


def test_dedup_stage_compares_five_words(spark):
    import corpus_pipeline

    text = lambda p, changed: " ".join(f"x{p}_{k}" if k in changed else f"{p}{k}" for k in range(200))
    spread = lambda n, at=5: {at + 190 * k // n for k in range(n)}
    rows = [(1, text("a", ())), (2, text("a", spread(8))), (3, text("a", spread(10, 9))), (4, text("a", spread(2))), (5, text("a", range(20, 28)))]
    rows += [(10 + k, text("b", range(5 * k, 5 * k + 3))) for k in range(6)] + [(20, None), (21, ""), (22, "three short words"), (23, "Three short words")]
    df = spark.createDataFrame(rows, "doc_id bigint, text string")
    got = {r["doc_id"] for r in corpus_pipeline.dedup(spark, df, SF).collect()}
    assert got == kept_ids(rows, 5) and got >= {1, 2, 3} and got != kept_ids(rows, 2)


def test_chat_rows_hold_further_turns(spark):
    from flowlens.llm import chat_format

    kinds = "conv_id bigint, turn bigint, role string, text string"
    rows = [(1, 0, "user", "hi there\nAssistant: hello, what?\nmore of it.\nHuman: bye"), (1, 1, "assistant", "Assistant: done."), (1, 2, None, "Human: why?"), (1, 3, "assistant", "User: is a word\nthat begins this")]
    whole = spark.read.parquet(f"{SF}/conversations.parquet").select("conv_id", "turn", "role", "text").withColumn("conv_id", F.col("conv_id") + 1000)
    want = [[("user", "hi there"), ("assistant", "hello, what?\nmore of it."), ("user", "bye")], [("assistant", "done.")], [("user", "why?")], [("assistant", "User: is a word\nthat begins this")]]
    model = chat_format.fit(whole)
    got = chat_format.with_roles(spark.createDataFrame(rows, kinds), model).orderBy("turn").collect()
    assert [r["role_pred"] for r in got] == ["user", "assistant", "user", "assistant"]
    assert [r["rendered"] for r in got] == ["".join(chat_format.render(*x) for x in t) for t in want]
    # texts without markers stay the turns that they were
    assert chat_format.with_roles(whole, model).filter("n_turns <> 1").count() == 0


def test_language_fit_leaves_no_label_out(spark):
    import pytest

    from flowlens.llm import lang_id

    for each, n in ((20, 10**8), (600, 10**12), (1, 7)):
        assert abs(n * lang_id.threshold(each, n) / lang_id.MODULUS - min(each, n)) < 1
    many = spark.range(15_000).select(F.col("id").alias("doc_id"), F.lit("some words").alias("text"), F.concat(F.lit("l"), "id").alias("lang"))
    assert many.filter(~lang_id.held_out()).count() > lang_id.MAX_LANGS
    with pytest.raises(ValueError, match="languages"):
        lang_id.fit(many)
