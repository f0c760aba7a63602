"""Operators against brute-force versions, on odd rows and on the smallest tables."""

import re
import sys
import zlib
from collections import Counter, defaultdict
from pathlib import Path

import numpy as np
import pytest
from pyspark.sql import functions as F

sys.path.insert(0, str(Path(__file__).resolve().parents[1]))
from conftest import SF, same  # noqa: E402

from flowlens.llm import ann, chat_format, lang_id, license_scan, mixing, near_dup, packing, quality_rules, sharding, token_counts  # noqa: E402
from flowlens.llm.oracles import ORACLES  # noqa: E402
from flowlens.llm.queries import QUERIES  # noqa: E402

KINDS = "doc_id bigint, text string, lang string, source string, n_chars bigint, words string, score double"
P = "the quick brown fox jumps over a lazy dog while seven wizards brew potent elixirs near an old stone bridge today"
ODD = [
    (1, P, "en", "a", 1, "x", 0.5), (1, P, "en", "a", 1, "x", 0.5), (2, P, "en", "a", 1, "x", 0.5), (3, P + " again", "en", None, 1, "x", None), (4, None, None, None, None, None, None), (5, "", "en", "b", 0, None, None),
    (6, " \n\t ", "en", "b", 4, None, None), (7, "one", "en", "b", 3, None, None), (None, P, "en", "b", 3, None, None), (8, "Licensed under CC BY-NC 4.0. <|endoftext|> All rights reserved.", "en", "c", 9, None, None),
    (9, "words and words and " * 9000, "en", "c", 9, None, None), (10, "1234 5678 !!!", None, "c", 9, None, None), (11, "Éa ß ñ 漢字 \U0001f600 été", "fr", "c", 9, None, None),
]


@pytest.fixture(scope="module")
def odd(spark):
    return spark.createDataFrame(ODD, KINDS).repartition(3)


@pytest.fixture(scope="module")
def empty(spark):
    return spark.createDataFrame([], KINDS)


@pytest.fixture(scope="module")
def docs(spark):
    return spark.read.parquet(f"{SF}/documents.parquet")


@pytest.mark.parametrize("name", sorted(ORACLES))
def test_against_sql(spark, duck, name):
    same(QUERIES[name](spark, SF), duck, ORACLES[name])


def statistics(t):
    w = re.findall(r"[^\x20\x09-\x0D]+", t or "")
    keys = [tuple(w[j : j + 8]) for j in range(len(w) - 7)]
    n, cover, seen, dup = Counter(keys), set(), set(), 0
    for j, k in enumerate(keys):
        if n[k] > 1:
            cover.update(range(j, j + 8))
    for line in (t or "").split("\n"):
        if re.search(r"[^\x20\x09-\x0D]", line):
            dup += line in seen
            seen.add(line)
    return len(w), sum(map(len, w)), len(re.findall(r"[#*$%&|<>]", t or "")), dup, len(cover), len(w) < 20 or 100 * len(cover) > 30 * len(w)


def test_quality_statistics(odd, docs):
    for df in (odd, docs.withColumn("words", F.lit(""))):
        got = quality_rules.judge(df, quality_rules.DecisionList()).select("text", "_q.n_words", "_q.word_chars", "_q.n_symbols", "_q.n_dup_lines", "_q.n_repeat_words", "_q.base_failed", "_kept").collect()
        for r in got:
            assert tuple(r[1:7]) == statistics(r["text"]), r["text"]
            assert r["_kept"] == (not r["base_failed"])


def test_quality_rules_learn(spark, docs, empty):
    big = SF.replace("0.001", "0.01")
    docs, labels = spark.read.parquet(f"{big}/documents.parquet"), spark.read.parquet(f"{big}/labels.parquet")
    half = F.pmod(F.xxhash64("doc_id", F.lit("half")), F.lit(2)) == 0
    rules = quality_rules.fit(docs, labels.filter(half))
    assert rules.rules
    held = quality_rules.judge(docs, rules).join(labels.filter(~half), "doc_id").select("quality", "_kept", "_rule").collect()
    bad, clean = ([r for r in held if r["quality"] == q] for q in (0, 1))
    assert sum(not r["_kept"] for r in bad) >= 0.75 * len(bad)
    assert sum(r["_rule"] > 0 for r in clean) <= 0.03 * len(clean)
    # the verdict is the list's, rule by rule
    got = quality_rules.judge(docs, rules).select("_q", "_rule", "_kept").collect()
    for r in got:
        holds = [all((r["_q"][n] > at) if above else (r["_q"][n] <= at) for n, above, at in rule.terms) for rule in rules.rules]
        assert r["_rule"] == (holds.index(True) + 1 if any(holds) else 0) and r["_kept"] == (not r["_q"]["base_failed"] and not any(holds))
    assert quality_rules.fit(docs, labels.filter("quality = 1")).rules == []
    none = labels.limit(0)
    assert quality_rules.fit(docs, none).rules == [] and quality_rules.fit(empty, labels).rules == [] and quality_rules.judge(empty, rules).count() == 0


def test_learner_on_numbers():
    rng = np.random.default_rng(5)
    x = rng.random((900, 3))
    bad = (x[:, 0] > 0.8) & (x[:, 1] <= 0.5)
    rules = quality_rules.learn(x, bad, np.arange(900) % 3 == 0, ("a", "b", "c"))
    assert rules.rules and all({t[0] for t in r.terms} <= {"a", "b", "c"} for r in rules.rules)
    assert sum(r.covered_bad for r in rules.rules) > 0.9 * bad.sum() and sum(r.covered_clean for r in rules.rules) < 0.05 * bad.sum()


def test_language(spark, odd, empty):
    docs = spark.read.parquet(f"{SF.replace('0.001', '0.01')}/documents.parquet")
    model = lang_id.fit(docs)
    got = lang_id.with_language(docs, model).select("lang", lang_id.held_out().alias("held_out"), "_lang.lang", "_lang.rejected").toDF("lang", "held_out", "pred", "rejected").collect()
    held = [r for r in got if r["held_out"] and r["lang"] is not None]
    assert len(held) > 200 and sum(r["lang"] == r["pred"] for r in held) >= 0.98 * len(held)
    assert sum(r["rejected"] for r in held) <= 0.01 * len(held)
    for r in lang_id.with_language(odd, model).select("text", "_lang.*").collect():
        assert 0 <= r["score"] <= 1
        assert (r["lang"] == "und") == (not r["text"] or not any(map(str.isalpha, r["text"])))
    assert lang_id.with_language(empty, lang_id.fit(empty)).count() == 0


def test_language_by_hand(spark, docs):
    """Each prediction is the centroid of the largest cosine, in plain arithmetic."""
    model = lang_id.fit(docs)
    for r in lang_id.with_language(docs, model).select("text", "_lang.*").limit(20).collect():
        v = [np.log1p(float(n)) * float(w) for n, w in zip(lang_id.grams(r["text"]), model.idf, strict=True)]
        size = sum(x * x for x in v) ** 0.5
        cos = [sum(a * float(b) for a, b in zip(v, c, strict=True)) / size for c in model.vectors]
        best = max(range(len(cos)), key=lambda k: cos[k])
        assert abs(cos[best] - r["score"]) < 1e-4 and (model.langs[best] == r["lang"] or sorted(cos)[-1] - sorted(cos)[-2] < 1e-5)


def brute_classes(rows, width=2):
    sets = {}
    for i, t in rows:
        w = (t or "").encode().lower().split()
        sets[i] = set() if not w else {tuple(w[k : k + width]) for k in range(max(1, len(w) - width + 1))}
    root = {i: i for i in sets}

    def find(x):
        while root[x] != x:
            x = root[x]
        return x

    ids = sorted(sets)
    for a in ids:
        for b in ids:
            if a < b and sets[a] and sets[b] and 100 * len(sets[a] & sets[b]) >= 80 * len(sets[a] | sets[b]):
                x, y = sorted((find(a), find(b)))
                root[y] = x
    return {i: (len(sets[i]), find(i)) for i in ids}


def test_near_dup(spark, odd, empty):
    rows = [(i, " ".join(f"w{(i % 7) * 1000 + k}" for k in range(60) if k % 50 != i // 7 and k % 41 != i // 9)) for i in range(60)]
    rows += [(100 + i, " ".join(f"p{k}" for k in range(40)) + " " + " ".join(f"q{i}_{k}" for k in range(12 + i))) for i in range(20)]
    df = spark.createDataFrame(rows, "doc_id bigint, text string")
    got = {r["doc_id"]: (r["n_shingles"], r["component_id"]) for r in near_dup.classes(df, 2).collect()}
    assert got == brute_classes(rows)
    out = near_dup.classes(odd, 2).collect()
    assert len(out) == len(ODD)
    by = {r["doc_id"]: r for r in out}
    assert by[2]["component_id"] == 1 and not by[2]["kept"] and by[4]["kept"] and by[5]["n_shingles"] == 0 and by[7]["n_shingles"] == 1
    assert by[None]["component_id"] in (None, 1) and by[None]["kept"] is not None
    assert near_dup.classes(empty).count() == 0
    kept = near_dup.keep_one(odd, 2)
    assert kept.columns == odd.columns and kept.filter("doc_id = 1").count() == 1 and kept.filter("doc_id in (2, 3)").count() == 0
    twice = odd.union(odd.filter("doc_id is null")).withColumn("m", F.create_map(F.lit("k"), F.lit(1)))
    kept = near_dup.keep_one(twice, 2)
    assert kept.columns == twice.columns and kept.filter("doc_id is null").count() == 2 and kept.filter("doc_id = 1").count() == 1
    assert near_dup.keep_one(odd.filter("doc_id is null or doc_id > 3"), 2).filter("doc_id is null").count() == 1
    assert near_dup.keep_one(empty, 2).count() == 0


def test_near_dup_random_families(spark):
    """Families whose members differ by some edits each, many of them near the threshold, and texts that share a long passage."""
    rng = np.random.default_rng(11)
    rows = []
    for f in range(6):
        base = [f"f{f}w{k}" for k in rng.integers(0, 500, 70)]
        for _ in range(25):
            own = list(base)
            for at in rng.integers(0, 70, rng.integers(0, 8)):
                own[at] = f"x{rng.integers(0, 10**6)}"
            rows.append(" ".join(own))
    passage = " ".join(f"p{k}" for k in range(60))
    rows += [passage + " " + " ".join(f"q{k}_{j}" for j in range(k % 25)) for k in range(50)]
    rows = list(enumerate(rows))
    got = {r["doc_id"]: (r["n_shingles"], r["component_id"]) for r in near_dup.classes(spark.createDataFrame(rows, "doc_id bigint, text string"), 2).collect()}
    assert got == brute_classes(rows, 2)


def test_components(spark):
    scratch = near_dup.Scratch(spark)
    chain = [(k, k + 1) for k in range(40)] + [(100, 200), (200, 150)]
    got = {r["node"]: r["root"] for r in near_dup.components(scratch, spark.createDataFrame(chain, "a bigint, b bigint")).collect()}
    assert got == {k: 0 for k in range(1, 41)} | {150: 100, 200: 100}


def library_ids(text):
    from flowlens import _tokenizer_assets
    from tokenizers import Tokenizer

    return Tokenizer.from_file(_tokenizer_assets.path("byte_bpe_50k.json")).encode(text or "", add_special_tokens=False).ids


def test_tokens_of_all_documents(spark, docs):
    texts = {r["doc_id"]: r["text"] for r in docs.collect()}
    got = QUERIES["op8_token_counts"](spark, SF).collect()
    assert len(got) == len(texts)
    ids = {i: library_ids(t) for i, t in texts.items()}
    for r in got:
        assert (r["n_bytes"], r["n_tokens"], r["over_limit"]) == (len((texts[r["doc_id"]] or "").encode()), len(ids[r["doc_id"]]), len(ids[r["doc_id"]]) > 512)
    pieces = QUERIES["op2_packing"](spark, SF).collect()
    assert sum(r["length"] for r in pieces) == sum(len(x) + 1 for x in ids.values())
    for r in pieces:
        part = np.array([*ids[r["doc_id"]], packing.END_ID][r["start"] : r["start"] + r["length"]], "<u4")
        assert (r["length"], r["ids_crc32"], r["doc_tokens"], r["offset"]) == (len(part), zlib.crc32(part.tobytes()), len(ids[r["doc_id"]]) + 1, 0)


def test_tokens_of_odd_characters(spark):
    """Characters of every kind, among them white space of other scripts, controls, new and private ones; also with the file of another library."""
    from flowlens import _tokenizer_assets
    import sentencepiece

    marks = "\x1c\x1d\x85\xa0\u1680\u2003\u2028\u200b\u3000\ufeff\u0301\u00bd\u2160\u0661\ua7ce\U0001fae9\U0001e7f0\U00031350\ue000\U0010fffd\u0378'\u2019"
    texts = [f"{a}{c}{b}" for c in marks for a, b in (("", ""), ("x", "y"), (" ", " "), ("1", "2"), ("\n", "\n"), ("a ", " b"), ("it", "s"))] + ["don't  stop\t\tnow \n\n x", "<|endoftext|>a<|endoftext|>", " <|endoftext|> "]
    df = spark.createDataFrame(list(enumerate(texts)), "doc_id bigint, text string")
    for r in token_counts.with_token_counts(df).collect():
        assert r["n_tokens"] == len(library_ids(r["text"])), repr(r["text"])
    for r in packing.pack(df).groupBy("doc_id").agg(F.first("doc_tokens").alias("n")).join(df, "doc_id").collect():
        assert r["n"] == len(library_ids(r["text"])) + 1, repr(r["text"])
    path = _tokenizer_assets.path("piece_bpe_32k.model")
    model = sentencepiece.SentencePieceProcessor(model_file=path)
    for r in token_counts.with_token_counts(df, path).collect():
        assert r["n_tokens"] == len(model.encode(r["text"]))
    share = token_counts.shortcut_share(spark.read.parquet(f"{SF}/documents.parquet")).first()
    assert 0 < share["n_whole"] <= share["n_pieces"] <= share["n_tokens"]


def test_tokens_and_packing(odd, empty):
    want = {r["text"]: library_ids(r["text"]) for r in odd.select("text").distinct().collect()}
    for r in token_counts.with_token_counts(odd).select("text", "n_tokens").collect():
        assert r["n_tokens"] == len(want[r["text"]])
    pieces = packing.pack(odd.filter("doc_id is not null").dropDuplicates(["doc_id"])).collect()
    texts = {r["doc_id"]: r["text"] for r in odd.collect()}
    by = defaultdict(list)
    for r in pieces:
        by[r["doc_id"]].append(r)
    assert len({r["sequence_id"] for r in pieces}) == len(pieces)
    for i, rows in by.items():
        rows.sort(key=lambda r: r["start"])
        ids = b"".join(bytes(r["ids"]) for r in rows)
        assert np.frombuffer(ids, "<u4").tolist() == [*want[texts[i]], packing.END_ID]
        assert all(r["length"] & (r["length"] - 1) == 0 and r["length"] <= 2048 and r["length"] * 4 == len(r["ids"]) for r in rows)
    assert packing.pack(empty).count() == 0
    assert packing.binary_pieces(2048 * 2 + 5) == [(0, 2048), (2048, 2048), (4096, 4), (4100, 1)]


def test_sharding(odd, docs, empty):
    for df in (odd, docs):
        got = sharding.assign(df.select("doc_id", "source", "text")).collect()
        n = Counter(r["shard"] for r in got)
        assert len(got) == df.count() and max(n.values()) - min(n.get(k, 0) for k in range(24)) <= 1
        for k in n:
            assert sorted(r["slot"] for r in got if r["shard"] == k) == list(range(n[k]))
    assert sharding.assign(empty).count() == 0


def test_mixing(odd, docs, empty):
    scratch = near_dup.Scratch(docs.sparkSession)
    slim = scratch.keep(mixing.slim_of(docs))
    rows = mixing.with_copies(slim, mixing.plan_mix(scratch, slim)).collect()
    taken, largest = Counter(), Counter()
    for r in rows:
        assert 0 <= r["copies"] <= 2
        taken[r["source"]] += r["size"] * r["copies"]
        largest[r["source"]] = max(largest[r["source"]], r["size"])
    for r in rows:
        assert abs(taken[r["source"]] - r["target"]) <= largest[r["source"]]
    out = mixing.mix(odd)
    assert out.columns == odd.columns and mixing.mix(odd).count() == out.count()
    assert mixing.mix(empty).count() == 0
    # thresholds against a plain walk in the order of hashes, also with three rounds
    for repeats, share in ((2, mixing.SHARE), (3, mixing.Fraction(5, 2))):
        plan = mixing.plan_mix(scratch, slim, share=share, repeats=repeats)
        got = mixing.with_copies(slim, plan).collect()
        by = defaultdict(list)
        for r in got:
            by[r["source"]].append(r)
        assert len({r["copies"] for r in got}) > 1
        for own in by.values():
            own.sort(key=lambda r: r["hash"])
            need, upto = own[0]["target"] - own[0]["rounds"] * own[0]["source_size"], 0
            for r in own:
                upto += r["size"]
                more = need > 0 and r["rounds"] < repeats and (upto <= need or 2 * (need - (upto - r["size"])) >= r["size"] and upto - r["size"] < need)
                assert r["size"] == 0 or r["copies"] == r["rounds"] + more
    goal = mixing.targets({"a": 10, "b": 100, None: 0}, {"a": 3, "b": 1, None: 2})
    assert goal == {"a": 20.0, "b": 145.0, None: 0.0}


def test_licenses(odd, empty):
    got = {r["doc_id"]: r for r in license_scan.summary(license_scan.scan_all(odd)).collect()}
    assert (got[8]["n_base"], got[8]["first_word"], got[8]["base_labels"], got[8]["labels"]) == (2, 2, "cc-by,reserved", "cc-by,cc-by-nc-4.0,reserved")
    assert got[4]["n_words"] == 0 and got[4]["labels"] == "" and got[4]["first_word"] is None
    long = " ".join(["filler"] * 500 + license_scan.TEMPLATES[2][1].split() + ["filler"] * 500)
    kelvin = "this wor\u212a is licensed under the gnu general public license version 3"  # lower-cased by Unicode rules it would be a word of the template
    df = odd.sparkSession.createDataFrame([(1, long), (2, "under the license that apache released"), (3, kelvin), (4, kelvin.replace("\u212a", "K"))], "doc_id bigint, text string")
    found = {r["doc_id"]: (r["labels"], r["score"]) for r in license_scan.summary(license_scan.scan_all(df)).collect()}
    assert found == {1: ("apache-2.0", 1.0), 2: ("", 0.0), 3: ("gpl,gpl-3.0", 1.0), 4: ("gpl,gpl-3.0", 1.0)}
    held = {r["doc_id"]: r["held"] for r in license_scan.license_blocks(df).filter("label = 'gpl-3.0'").collect()}
    assert held[4] == held[3] + 1
    assert license_scan.license_blocks(empty).count() == 0 and license_scan.summary(license_scan.scan_all(empty)).count() == 0


def test_neighbours(spark):
    rng = np.random.default_rng(7)
    v = rng.normal(size=(400, 16)).astype(np.float32)
    v[50:120] = v[0]
    rows = [(int(i), [float(x) for x in r]) for i, r in enumerate(v)]
    rows += [(1000, None), (1001, [0.0] * 16), (1002, [float("nan")] * 16), (1003, [None] * 16), (None, [1.0] * 16), (1004, [1.0] * 8), rows[3]]
    df = spark.createDataFrame(rows, "vec_id bigint, embedding array<float>").repartition(5)
    got = ann.nearest(df, lambda i: F.pmod(i, F.lit(50)) == 0, 5).orderBy("query_id", "rank").collect()
    x = v.astype(np.float64)
    norm = np.sqrt((x * x).sum(axis=1))
    for q in range(0, 400, 50):
        s = (x @ x[q]) / (norm * norm[q])
        want = sorted((i for i in range(400) if i != q), key=lambda i: (-round(s[i], 12), i))[:5]
        mine = [r for r in got if r["query_id"] == q]
        assert [r["rank"] for r in mine] == [1, 2, 3, 4, 5]
        assert [r["vec_id"] for r in mine] == want and np.allclose([r["score"] for r in mine], s[want], atol=1e-12)
    again = ann.nearest(df, lambda i: F.pmod(i, F.lit(50)) == 0, 5, round_bytes=500).orderBy("query_id", "rank").collect()  # several rounds
    assert again == got
    assert ann.nearest(df.filter("vec_id < 0"), lambda i: i == 0).count() == 0
    wide = spark.createDataFrame([(0, [1e200, 2e200]), (1, [1e-200, 2e-200]), (2, [2.0, 1.0]), (3, [5e-324, 0.0]), (4, [1e308, -1e308])], "vec_id bigint, embedding array<double>").withColumn("score", F.lit("x"))
    out = ann.nearest(wide, lambda i: i == 0, 5).orderBy("rank").collect()
    assert [r["vec_id"] for r in out] == [1, 2, 3, 4] and np.allclose([r["score"] for r in out], [1, 0.8, 0.2**0.5, -(0.1**0.5)])


def test_columns_of_clashing_names(spark, odd):
    """Operators replace a column of a name that they return, and carry the others along."""
    names = ["shard", "slot", "n_tokens", "turns", "rendered", "start", "label", "held", "size", "_row", "_lang", "_q", "_kept", "copies", "row", "id", "source_size", "a.b"]
    df = odd.select("*", *(F.lit("mine").alias(n) for n in names))
    sharded = sharding.assign(df)
    assert sorted(sharded.columns) == sorted(df.columns) and dict(sharded.dtypes)["shard"] == "int" and sharded.filter("`a.b` = 'mine'").count() == len(ODD)
    counted = token_counts.with_token_counts(df)
    assert counted.columns == df.columns and dict(counted.dtypes)["n_tokens"] == "bigint"
    model = chat_format.fit(spark.read.parquet(f"{SF}/conversations.parquet"))
    parsed = chat_format.parse(df, model)
    assert sorted(parsed.columns) == sorted(df.columns) and parsed.filter("rendered = 'mine'").count() == 0
    found = license_scan.license_blocks(df)
    assert len(set(found.columns)) == len(found.columns) and found.filter("label = 'mine'").count() == 0 and found.count() > 0
    assert mixing.mix(df).columns == df.columns and mixing.mix(df).filter("copies <> 'mine'").count() == 0
    assert near_dup.keep_one(df, 2).columns == df.columns
    assert lang_id.with_language(df, lang_id.fit(df)).columns == df.columns
    assert quality_rules.judge(df, quality_rules.DecisionList()).filter("_kept").count() >= 1


def test_chat(spark):
    rows = spark.read.parquet(f"{SF}/conversations.parquet")
    model = chat_format.fit(rows)
    got = chat_format.with_roles(rows, model).collect()
    assert len(got) == rows.count() and all(r["role"] == r["role_pred"] and r["begins"] for r in got)
    hidden = chat_format.with_roles(rows.withColumn("role", F.when(F.col("turn") % 3 != 1, F.col("role"))), model).select("conv_id", "turn", "role_pred").join(rows, ["conv_id", "turn"]).collect()
    assert sum(r["role"] == r["role_pred"] for r in hidden) > 0.95 * len(hidden)
    long = spark.createDataFrame([(1, k, ("user", "assistant")[k % 2] if k % 5 == 0 else None, "line one\nline two") for k in range(300)] + [(None, None, None, None)], "conv_id bigint, turn bigint, role string, text string")
    out = chat_format.with_roles(long, model).orderBy("turn").collect()
    assert len(out) == 301 and all(r["role_pred"] == r["role"] for r in out if r["role"])
    assert chat_format.with_roles(long.limit(0), model).count() == 0 and chat_format.with_roles(long.limit(0), chat_format.fit(long.limit(0))).count() == 0


def best_path(m, scores):
    """Of all sequences of states, the one with the largest sum; by trying them all."""
    from itertools import product

    n = len(m.start)
    worth = lambda p: m.start[p[0]] + scores[0][p[0]] + sum(m.step[a, b] + scores[k][b] for k, (a, b) in enumerate(zip(p, p[1:]), 1))
    return max((worth(p), p) for p in product(range(n), repeat=len(scores)))


def test_viterbi_against_all_paths(spark):
    model = chat_format.fit(spark.read.parquet(f"{SF}/conversations.parquet"))
    rng = np.random.default_rng(3)
    for _ in range(4):
        scores = rng.normal(size=(5, 6)) * 3
        worth, path = best_path(model, scores)
        assert tuple(model.path(scores)) == path
        assert np.isclose(worth, (model.block(scores[:2])[6][:, None] + model.block(scores[2:])[:6]).max())


@pytest.mark.parametrize("sizes", [(64, 4096), (8, 3)])
def test_raw_transcripts_over_blocks(spark, monkeypatch, sizes):
    """The pieces of a conversation of many blocks, and of blocks of blocks, put together, are what one pass over the whole transcript renders."""
    monkeypatch.setattr(chat_format, "BLOCK_TURNS", sizes[0])
    monkeypatch.setattr(chat_format, "CHAIN", sizes[1])
    rows = spark.read.parquet(f"{SF}/conversations.parquet")
    model = chat_format.fit(rows)
    lines = [("", "User: ", "**Assistant**: ")[(k % 3 > 0) * (1 + k % 2)] + f"words of line {k}{'?' if k % 2 else '.'}" for k in range(200)]
    df = spark.createDataFrame([(7, k, None, t) for k, t in enumerate(lines)] + [(8, 0, None, None)], "conv_id bigint, turn bigint, role string, text string")
    got = chat_format.with_roles(df, model, raw=True).filter("conv_id = 7").orderBy("turn").collect()
    whole = chat_format.parse_transcript(model, "\n".join(lines))
    assert "".join(r["rendered"] for r in got) == "".join(chat_format.render(*t) for t in whole)
    assert sum(r["begins"] for r in got) == len(whole)


def test_chat_accuracy_on_held_out_conversations(spark):
    got = QUERIES["op6_chat_format"](spark, SF.replace("0.001", "0.01")).filter("held_out").collect()
    assert len(got) > 100
    assert sum(r["role"] == r["role_pred"] for r in got) > 0.9 * len(got)


def test_transcripts(spark):
    model = chat_format.fit(spark.read.parquet(f"{SF}/conversations.parquet"))
    text = "System: be brief\nUser: what is it?\nmore of it\n\n**Assistant**: an answer.\nwith two lines\nHuman: thanks"
    assert chat_format.parse_transcript(model, text) == [("system", "be brief"), ("user", "what is it?\nmore of it\n"), ("assistant", "an answer.\nwith two lines"), ("user", "thanks")]
    assert chat_format.parse_transcript(model, None) == [] and chat_format.parse_transcript(model, " ") == []
    df = spark.createDataFrame([(1, text), (2, None)], "id bigint, text string")
    assert [len(r["turns"]) for r in chat_format.parse(df, model).orderBy("id").collect()] == [4, 0]


def test_block_viterbi():
    """Chained blocks give a path as good as one pass over the whole."""
    rng = np.random.default_rng(2)
    log = lambda x: np.log(x / x.sum(axis=-1, keepdims=True))
    m = chat_format.RoleModel(log(rng.random(6)), log(rng.random((6, 6))), log(rng.random((6, 10))), log(rng.random((6, 4))))
    s = rng.normal(size=(40, 6))
    whole = m.path(s)
    worth = lambda p: m.start[p[0]] + s[0][p[0]] + sum(m.step[a, b] + s[k][b] for k, (a, b) in enumerate(zip(p, p[1:]), 1))
    best = m.block(s[:15])[6]
    via = best[:, None] + m.block(s[15:])[:6]
    assert np.isclose(via.max(), worth(whole))


def test_pipeline_of_odd_tables(spark, odd, tmp_path):
    import corpus_pipeline

    docs = spark.read.parquet(f"{SF}/documents.parquet").limit(60)
    some = docs.select("doc_id", "text", "lang", "source", F.col("n_chars").cast("long").alias("n_chars"), F.lit("x").alias("words"), F.lit(1.0).alias("shard"))
    more = odd.select("doc_id", "text", "lang", "source", F.col("n_chars").cast("long").alias("n_chars"), "words", F.col("score").alias("shard"))
    spark.read.parquet(f"{SF}/labels.parquet").write.parquet(f"{tmp_path}/labels.parquet")
    for name, df in (("none", some.limit(0)), ("odd", some.union(more))):
        now = near_dup.Scratch(spark).keep(df)
        for stage, f in corpus_pipeline.STAGES:
            after = f(spark, now, str(tmp_path))
            assert stage == "packed" or after.columns == df.columns
            now = near_dup.Scratch(spark).keep(after)
        assert (now.count() == 0) == (name == "none")


def test_pipeline(spark, monkeypatch):
    """Every stage works on what its predecessor kept and returns the columns of documents; the last one packs each text's ids, as often as the mixture has it."""
    import corpus_pipeline

    docs = spark.read.parquet(f"{SF}/documents.parquet")
    seen = []

    def watched(stage):
        def run(spark, now, sf_dir):
            assert now.columns == docs.columns
            seen.append([(r["doc_id"], r["text"]) for r in now.select("doc_id", "text").collect()])
            return stage(spark, now, sf_dir)

        return run

    assert [n for n, _ in corpus_pipeline.STAGES] == ["quality", "language", "dedup", "mixture", "packed"]
    monkeypatch.setattr(corpus_pipeline, "STAGES", [(n, watched(f)) for n, f in corpus_pipeline.STAGES])
    got = Counter()
    for r in corpus_pipeline.run(spark, SF).collect():
        got[r["doc_id"], r["doc_tokens"]] += r["length"]
    whole, judged, near, one, mixed = seen
    assert set(whole) >= set(judged) >= set(near) >= set(one) >= set(mixed) and len(whole) == docs.count()
    assert {i for i, _ in one} == {i for i, (_, c) in brute_classes(near, 5).items() if i == c}
    want = Counter()
    for i, text in mixed:
        want[i, len(library_ids(text)) + 1] += 1
    assert {k: n * k[1] for k, n in want.items()} == got
