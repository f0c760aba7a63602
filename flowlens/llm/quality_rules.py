"""Quality rules: a learned decision list over text statistics, all in Spark expressions.

Statistics are computed per text by built-in functions. Sequential covering learns ordered rules for low quality from a
bounded sample of labelled rows: a rule grows by the threshold with the best information gain until it covers no clean
row, and is then pruned on rows it hasn't seen. The list is emitted as one ordered ``CASE`` expression.
"""

from __future__ import annotations

from dataclasses import dataclass, field

import numpy as np
from pyspark.sql import Column, DataFrame, SparkSession
from pyspark.sql import functions as F

from flowlens.llm.common import let, words

#: Ratios that the rules may use; each is a number per text.
FEATURES = ("words", "word_length", "symbols_per_word", "duplicate_line_share", "repeated_word_share", "distinct_word_share", "capital_share", "exclamations_per_word", "digit_share")
#: Labelled rows that a fit reads at most (in expectation; chosen by hash of their id).
MAX_LABELLED = 20_000
WINDOW = 8


def _repeated_words(ws: Column) -> Column:
    """Words in windows of 8 words that occur twice or more in the text.

    Each window is keyed by a 64-bit hash of its words' 64-bit hashes; keys are sorted with their places, equal
    neighbours are the repeats, and the union of their places is counted. Time is n log n in the words of the text.
    """

    def covered(keyed: Column) -> Column:
        last = F.size(keyed) - 1
        same = lambda j, x: F.element_at(keyed, j)["h"] == x["h"]
        hit = F.filter(keyed, lambda x, j: F.when(j > 0, same(F.greatest(j, F.lit(1)), x)).otherwise(False) | F.when(j < last, same(F.least(j, last - 1) + 2, x)).otherwise(False))
        places = F.sort_array(F.transform(hit, lambda x: x["i"]))
        start = F.struct(F.lit(0).alias("end"), F.lit(0).alias("n"))
        step = lambda acc, i: F.struct((i + WINDOW).alias("end"), (acc["n"] + i + WINDOW - F.greatest(acc["end"], i)).alias("n"))
        return F.aggregate(places, start, step, lambda acc: acc["n"])

    def windows(wh: Column) -> Column:
        return F.transform(F.sequence(F.lit(1), F.size(wh) - (WINDOW - 1)), lambda i: F.xxhash64(F.slice(wh, i, WINDOW)))

    def of(win: Column) -> Column:
        keyed = F.array_sort(F.transform(win, lambda h, i: F.struct(h.alias("h"), i.alias("i"))))
        return F.when(F.size(F.array_distinct(win)) == F.size(win), F.lit(0)).otherwise(let(keyed, covered))

    return F.when(F.size(ws) <= WINDOW, F.lit(0)).otherwise(let(F.transform(ws, lambda w: F.xxhash64(w)), lambda wh: let(windows(wh), of)))


def with_statistics(docs: DataFrame, text: str = "text") -> DataFrame:
    """``docs`` with a struct column ``_q`` of counts and ratios of the whole text, of any length. A null text counts as empty; every ratio of an empty
    text is 0. Repeated rows get equal values; columns ``_q`` and ``_q0`` are replaced; an empty table gives no rows."""
    body = F.coalesce(F.col(text), F.lit(""))
    lines = F.filter(F.split(body, "\n"), lambda s: s.rlike(r"[^\x20\x09-\x0D]"))

    # one pass leaves the few characters that are counted by kind
    few = F.regexp_replace(body, r"[^#*$%&|<>A-Z!0-9]+", "")
    kinds = {"symbols": r"[#*$%&|<>]", "capitals": "[A-Z]", "exclamations": "!", "digits": "[0-9]"}
    counted = let(few, lambda r: F.struct(*(F.regexp_count(r, F.lit(p)).cast("long").alias(k) for k, p in kinds.items())))

    def of(ws: Column, signs: Column) -> Column:
        n = F.size(ws)
        return F.struct(
            n.cast("long").alias("n_words"),
            F.length(F.concat_ws("", ws)).cast("long").alias("word_chars"),
            signs["symbols"].alias("n_symbols"),
            let(lines, lambda k: F.struct((F.size(k) - F.size(F.array_distinct(k))).cast("long").alias("dup"), F.size(k).cast("long").alias("all"))).alias("lines"),
            _repeated_words(ws).cast("long").alias("n_repeat_words"),
            F.size(F.array_distinct(ws)).cast("long").alias("n_distinct"),
            signs["capitals"].alias("n_capitals"),
            signs["exclamations"].alias("n_exclamations"),
            signs["digits"].alias("n_digits"),
        )

    q = F.col("_q0")
    share = lambda a, b: F.when(b > 0, a / b).otherwise(F.lit(0.0))
    ratios = (
        q["n_words"].cast("double"), share(q["word_chars"], q["n_words"]), share(q["n_symbols"], q["n_words"]), share(q["lines"]["dup"], q["lines"]["all"]),
        share(q["n_repeat_words"], q["n_words"]), share(q["n_distinct"], q["n_words"]), share(q["n_capitals"], q["word_chars"]), share(q["n_exclamations"], q["n_words"]), share(q["n_digits"], q["word_chars"]),
    )
    counts = [q[c].alias(c) for c in ("n_words", "word_chars", "n_symbols", "n_repeat_words")] + [q["lines"]["dup"].alias("n_dup_lines")]
    failed = ((q["n_words"] < 20) | (100 * q["n_repeat_words"] > 30 * q["n_words"])).alias("base_failed")
    made = docs.withColumn("_q0", let(words(F.col(text)), lambda ws: let(counted, lambda signs: of(ws, signs))))
    return made.withColumn("_q", F.struct(*counts, failed, *(r.alias(f) for f, r in zip(FEATURES, ratios, strict=True)))).drop("_q0")


@dataclass
class Rule:
    """A conjunction of (feature, is above, threshold)."""

    terms: list[tuple[str, bool, float]]
    covered_bad: int = 0
    covered_clean: int = 0

    def column(self, q: Column) -> Column:
        out = F.lit(True)
        for name, above, at in self.terms:
            out = out & ((q[name] > at) if above else (q[name] <= at))
        return out

    def __str__(self) -> str:
        return " AND ".join(f"{n} {'>' if a else '<='} {t:.6g}" for n, a, t in self.terms)


@dataclass
class DecisionList:
    """Ordered rules for low quality; a text that none covers is kept."""

    rules: list[Rule] = field(default_factory=list)

    def verdict(self, q: Column) -> Column:
        """The number of the first rule that covers the text, from 1; else 0."""
        out = None
        for k, r in enumerate(self.rules, 1):
            out = F.when(r.column(q), F.lit(k)) if out is None else out.when(r.column(q), F.lit(k))
        return F.lit(0) if out is None else out.otherwise(F.lit(0))

    def describe(self) -> list[str]:
        return [f"{r} -> reject ({r.covered_bad} bad, {r.covered_clean} clean)" for r in self.rules]


def _holds(x: np.ndarray, terms: list[tuple[int, bool, float]]) -> np.ndarray:
    out = np.ones(len(x), bool)
    for j, above, at in terms:
        out &= (x[:, j] > at) if above else (x[:, j] <= at)
    return out


def _best_term(x: np.ndarray, bad: np.ndarray) -> tuple[float, tuple[int, bool, float]] | None:
    """The threshold with the largest gain in information about ``bad``, over all features and both sides."""
    p0, n0 = bad.sum(), (~bad).sum()
    before, best = np.log2(p0 / (p0 + n0)), None
    for j in range(x.shape[1]):
        order = np.argsort(x[:, j], kind="stable")
        v, b = x[order, j], bad[order]
        cut = np.flatnonzero(v[1:] > v[:-1])
        if not len(cut):
            continue
        below_p, below_n = np.cumsum(b)[cut], np.cumsum(~b)[cut]
        for above, p, n in ((False, below_p, below_n), (True, p0 - below_p, n0 - below_n)):
            with np.errstate(divide="ignore", invalid="ignore"):
                gain = np.where(p > 0, p * (np.log2(p / (p + n)) - before), -1.0)
            k = int(np.argmax(gain))
            if gain[k] > 1e-9 and (best is None or gain[k] > best[0]):
                best = float(gain[k]), (j, above, float((v[cut[k]] + v[cut[k] + 1]) / 2))
    return best


def learn(x: np.ndarray, bad: np.ndarray, held: np.ndarray, names: tuple[str, ...] = FEATURES, max_rules: int = 12, max_terms: int = 4, precision: float = 0.995) -> DecisionList:
    """Sequential covering. ``held`` marks the rows for pruning.

    For each rule one conjunction is grown from the best threshold of every feature and pruned on the held rows; of those that cover 3 bad rows or more
    at the asked precision, on all rows and on the held ones, the one with most bad rows is taken, and its rows leave. The list ends when none is left, so
    a feature that fails doesn't end it for the others.
    """
    out, left = DecisionList(), np.ones(len(bad), bool)
    for _ in range(max_rules):
        best = None
        for j in range(x.shape[1]):
            terms = _grow(x[left & ~held], bad[left & ~held], j, max_terms)
            if not terms:
                continue
            terms = _prune(x[left & held], bad[left & held], terms)
            hit = _holds(x, terms) & left
            p, n = int((hit & bad).sum()), int((hit & ~bad).sum())
            hp, hn = int((hit & held & bad).sum()), int((hit & held & ~bad).sum())
            if p >= 3 and p >= precision * (p + n) and hp >= precision * (hp + hn) and (best is None or (p, -n) > best[0]):
                best = (p, -n), terms, hit
        if best is None:
            break
        (p, n), terms, hit = best
        out.rules.append(Rule([(names[j], a, t) for j, a, t in terms], p, -n))
        left &= ~hit
    return out


def _grow(x: np.ndarray, bad: np.ndarray, first: int, max_terms: int) -> list[tuple[int, bool, float]]:
    """A conjunction that begins with feature ``first`` and grows until it covers no clean row."""
    terms: list[tuple[int, bool, float]] = []
    while bad.any() and not bad.all() and len(terms) < max_terms:
        found = _best_term(x, bad) if terms else _best_term(x[:, [first]], bad)
        if found is None:
            break
        j, above, at = found[1]
        terms.append((j if terms else first, above, at))
        keep = _holds(x, terms[-1:])
        x, bad = x[keep], bad[keep]
    return terms


def _prune(x: np.ndarray, bad: np.ndarray, terms: list[tuple[int, bool, float]]) -> list[tuple[int, bool, float]]:
    """Last terms go as long as the rest is worth as much on rows that growing hasn't seen."""

    def worth(t: list[tuple[int, bool, float]]) -> float:
        hit = _holds(x, t)
        p, n = (hit & bad).sum(), (hit & ~bad).sum()
        return (p - n) / (p + n) if p + n else -1.0

    while len(terms) > 1 and worth(terms[:-1]) >= worth(terms):
        terms = terms[:-1]
    return terms


def fit(docs: DataFrame, labels: DataFrame, max_labelled: int = MAX_LABELLED) -> DecisionList:
    """A decision list from the texts of at most about ``max_labelled`` labelled documents, chosen by hash of doc_id.

    Labels without id or quality are left out; of an id's several labels the lowest counts, and of its several texts the smallest. Without labels of
    both kinds, or without documents, the list is empty. The labels sent to the executors, and the statistics sent to the driver, are bounded by
    ``max_labelled``. Other columns aren't read.
    """
    known = labels.filter("doc_id is not null and quality is not null").groupBy("doc_id").agg(F.min("quality").alias("quality"))
    n = known.count()
    if n > max_labelled:
        known = known.filter(F.pmod(F.xxhash64("doc_id"), F.lit(1 << 60)) < (max_labelled << 60) // n)
    known = known.withColumn("held", F.pmod(F.xxhash64("doc_id", F.lit("prune")), F.lit(3)) == 0)
    some = docs.select("doc_id", "text").join(F.broadcast(known), "doc_id").groupBy("doc_id", "quality", "held").agg(F.min("text").alias("text"))
    rows = with_statistics(some).select("quality", "held", *(F.col("_q")[f].alias(f) for f in FEATURES)).collect()
    if not rows:
        return DecisionList()
    got = np.array([[float(v) for v in r] for r in rows])
    got = got[np.lexsort(got.T[::-1])]  # the order of tasks must not matter
    return learn(got[:, 2:], got[:, 0] == 0, got[:, 1] == 1)


def judge(docs: DataFrame, rules: DecisionList) -> DataFrame:
    """``docs`` with ``_q`` (statistics), ``_rule`` (number of the rule that covers it, or 0) and ``_kept``. One narrow pass; no shuffle.

    Null and empty texts fail the base rules (no 20 words). Columns of these names are replaced; repeated rows get equal verdicts; an empty table gives no rows."""
    q = F.col("_q")
    made = with_statistics(docs).withColumn("_rule", rules.verdict(q))
    return made.withColumn("_kept", ~q["base_failed"] & (F.col("_rule") == 0))


def rules_for(spark: SparkSession, docs: DataFrame, sf_dir: str) -> DecisionList:
    return fit(docs, spark.read.parquet(f"{sf_dir}/labels.parquet"))
