"""Chat formatting: roles of a transcript's lines by a hidden Markov model, then canonical turns.

A state is a role with whether the line begins a turn or goes on with it. A line is seen through its speaker marker, whether
it is known to begin a turn, its length and its signs. Transitions and line features are counted over all labelled rows, in Spark.
Viterbi's path is found in blocks of rows: each block of a long conversation is first reduced to the best score from every entry
state to every exit state, these small matrices are chained, and the blocks are then decoded apart.
"""

from __future__ import annotations

import re
from collections.abc import Iterable, Iterator
from dataclasses import dataclass

import numpy as np
import pandas as pd
import pyarrow as pa
from pyspark.sql import DataFrame
from pyspark.sql import Window as W
from pyspark.sql import functions as F

from flowlens.llm.common import Scratch, number_rows, ship

ROLES = ("system", "user", "assistant")
#: States 0 to 2 begin a turn of a role, 3 to 5 go on with it.
N = 2 * len(ROLES)
#: Rows in a block, and blocks whose matrices one task chains; more go through a level of blocks of blocks.
BLOCK_TURNS, CHAIN = 64, 4096
#: Probability that a turn's first line bears no marker, and that a marker is wrong.
BARE, WRONG = 0.2, 1e-6

# Names by which speakers are marked.
NAMES = {
    "system": ("system", "instruction", "instructions", "developer", "context"),
    "user": ("user", "human", "customer", "client", "question", "q", "you", "me", "prompter"),
    "assistant": ("assistant", "ai", "bot", "gpt", "model", "agent", "answer", "a", "support"),
}
_ROLE = {n: k for k, r in enumerate(ROLES) for n in NAMES[r]}
_MARK = re.compile(r"^\s*(?:[#>*\-\[(<|]+\s*)?([A-Za-z]+)\s*(?:[\])>|*]+\s*)?[:：]\s*(?:\*+\s*)?")


def marker(line: str) -> tuple[int, str]:
    """The role that a line's marker names (-1: none) and the line without it."""
    m = _MARK.match(line)
    role = _ROLE.get(m[1].lower(), -1) if m else -1
    return (role, line[m.end() :]) if role >= 0 else (-1, line)


def named(role: str | None) -> int:
    """The role that a speaker's name means, -1 for null and unknown names."""
    return _ROLE.get(role.strip().strip(":").lower(), -1) if role else -1


def features(line: str) -> tuple[int, int]:
    """Length class and sign class of a line."""
    n, end = len(line), line.rstrip()[-1:]
    return min(9, n.bit_length()), 0 if not end else 1 if end == "?" else 2 if end in ".!:" else 3


@dataclass
class RoleModel:
    start: np.ndarray
    step: np.ndarray
    length: np.ndarray
    sign: np.ndarray

    def scores(self, marks: np.ndarray, edges: np.ndarray, seen: np.ndarray) -> np.ndarray:
        """Log-probability of each line under each state. marks: role or -1; edges: 1 begins a turn, 0 goes on, -1 unknown; seen: features."""
        out = self.length[:, seen[:, 0]].T + self.sign[:, seen[:, 1]].T
        begins, role = np.arange(N) < len(ROLES), np.arange(N) % len(ROLES)
        bare, m = marks[:, None] < 0, marks[:, None]
        out = out + np.where(begins, np.where(bare, np.log(BARE), np.where(m == role, np.log(1 - BARE), np.log(WRONG))), np.where(bare, 0.0, np.log(WRONG)))
        return np.where((edges[:, None] >= 0) & (edges[:, None] != begins), -1e9, out)

    def block(self, scores: np.ndarray) -> np.ndarray:
        """Best score from each state before the block, and from the start (last row), to each state at its end."""
        best = np.vstack([self.step, self.start]) + scores[0]
        for s in scores[1:]:
            best = (best[:, :, None] + self.step[None]).max(axis=1) + s
        return best

    def path(self, scores: np.ndarray, entry: int = -1, leave: int = -1) -> np.ndarray:
        """The best states, after state ``entry`` (-1: at the start) and ending in ``leave`` (-1: any)."""
        best, back = (self.start if entry < 0 else self.step[entry]) + scores[0], []
        for s in scores[1:]:
            via = best[:, None] + self.step
            back.append(via.argmax(axis=0))
            best = via.max(axis=0) + s
        out = [int(best.argmax()) if leave < 0 else leave]
        for b in reversed(back):
            out.append(int(b[out[-1]]))
        return np.array(out[::-1])


def fit(conversations: DataFrame) -> RoleModel:
    """Counts, smoothed by one, over all rows with conv_id, turn, text and a known role; without any, even probabilities.

    Steps between rows are counted within blocks of BLOCK_TURNS turns, so no task gathers a conversation. Only the counts, 6 by 40 and 6 by 6 at most, reach
    the driver. Rows count as often as they occur, of equal turns in the order of their roles. Other columns aren't read.
    """
    names = F.create_map(*(F.lit(x) for n, k in _ROLE.items() for x in (n, k)))
    rows = conversations.select("conv_id", "turn", "text", names[F.lower(F.rtrim(F.trim(F.col("role").cast("string")), F.lit(":")))].alias("role")).filter("conv_id is not null and turn is not null and text is not null and role is not null")
    line = rows.select("role", F.posexplode(F.split("text", "\n")).alias("k", "line"))
    end = F.regexp_extract("line", r"(\S)\s*\z", 1)
    size = F.when(F.length("line") == 0, 0).otherwise(F.least(F.lit(9), F.length(F.bin(F.length("line")))))
    sign = F.when(end == "", 0).when(end == "?", 1).when(end.isin(".", "!", ":"), 2).otherwise(3)
    seen = line.groupBy("role", (F.col("k") > 0).cast("int").alias("on"), size.alias("size"), sign.alias("sign")).count().collect()
    last = (F.instr("text", "\n") > 0).cast("int")
    own = W.partitionBy("conv_id", F.floor(F.col("turn") / BLOCK_TURNS)).orderBy("turn", "role")
    slim = rows.select("conv_id", "turn", "role", last.alias("on"))
    steps = slim.withColumn("before", F.lag(F.struct("role", "on")).over(own)).filter("before is not null").groupBy("before.role", "before.on", F.col("role").alias("to")).count().collect()
    begun = rows.groupBy("conv_id").agg(F.min(F.struct("turn", "role")).alias("first")).groupBy("first.role").count().collect()
    half = len(ROLES)
    start, step, length, signs = np.ones(N), np.ones((N, N)), np.ones((N, 10)), np.ones((N, 4))
    start[half:] = 1e-9
    step[:, half:] = 1e-9
    for r in seen:
        state = r["role"] + half * r["on"]
        length[state, r["size"]] += r["count"]
        signs[state, r["sign"]] += r["count"]
    for r in steps:
        step[r["role"] + half * r["on"], r["to"]] += r["count"]
    several = {k: sum(r["count"] for r in seen if r["role"] == k and r["on"]) for k in range(half)}
    for r in line.filter("k = 1").groupBy("role").count().collect():  # first steps from a turn's begin to its second line
        step[r["role"], r["role"] + half] += r["count"]
        several[r["role"]] -= r["count"]
    for k, n in several.items():
        step[k + half, k + half] += n
    for r in begun:
        start[r["role"]] += r["count"]
    for k in range(N):
        step[k, half + k % half] += 1  # a turn may go on
    log = lambda x: np.log(x / x.sum(axis=-1, keepdims=True))
    return RoleModel(log(start), log(step), log(length), log(signs))


def render(role: str, text: str) -> str:
    """The canonical form of a turn."""
    return f"<|{role}|>\n{text}\n<|end|>\n"


def _turns(path: Iterable[int], bodies: Iterable[str]) -> list[tuple[str, str]]:
    """(role, text) of each turn of lines with their states; the first line begins one."""
    turns: list[tuple[str, list[str]]] = []
    for k, (s, b) in enumerate(zip(path, bodies, strict=True)):
        if s < len(ROLES) or not k:
            turns.append((ROLES[s % len(ROLES)], []))
        turns[-1][1].append(b)
    return [(r, "\n".join(b)) for r, b in turns]


def _piece(state: int, body: str, opens: bool, first: bool) -> str:
    """A line of the canonical transcript: what it begins is closed by the next line that begins a turn, or by the transcript's end."""
    return ("" if first else "\n<|end|>\n") + f"<|{ROLES[state % len(ROLES)]}|>\n{body}" if opens else f"\n{body}"


def parse_transcript(model: RoleModel, text: str | None) -> list[tuple[str, str]]:
    """(role, text) of each turn of a raw transcript; markers are taken off. No turns for null and blank texts."""
    if not text or not text.strip():
        return []
    marks, bodies = zip(*map(marker, text.split("\n")), strict=True)
    path = model.path(model.scores(np.array(marks), np.full(len(marks), -1), np.array([features(b) for b in bodies])))
    return _turns(path, bodies)


def parse(transcripts: DataFrame, model: RoleModel, text: str = "text") -> DataFrame:
    """``transcripts`` with ``turns``, an array of (role, text), and ``rendered``, the canonical text; columns of these names are replaced.

    Null, empty and blank texts have no turns and an empty rendering. A text is parsed whole, whatever its length; repeated rows alike. For transcripts
    too long for one row, see ``with_roles`` and its ``raw``.
    """
    ship(transcripts.sparkSession)
    transcripts = transcripts.drop("turns", "rendered")

    def run(texts: pd.Series) -> pd.DataFrame:
        got = [parse_transcript(model, t) for t in texts]
        return pd.DataFrame({"turns": [[{"role": r, "text": b} for r, b in t] for t in got], "rendered": ["".join(render(*t) for t in g) for g in got]})

    udf = F.pandas_udf(run, "turns array<struct<role:string,text:string>>, rendered string")
    return transcripts.withColumn("_p", udf(F.col(text))).select("*", "_p.turns", "_p.rendered").drop("_p")


def _groups(batches: Iterator[pa.RecordBatch], keys: int) -> Iterator[list[tuple]]:
    """Consecutive rows that agree in their first ``keys`` columns."""
    held: list[tuple] = []
    for b in batches:
        for row in zip(*(c.to_pylist() for c in b.columns), strict=True):
            if held and held[0][:keys] != row[:keys]:
                yield held
                held = []
            held.append(row)
    if held:
        yield held


def _lines(rows: list[tuple], model: RoleModel, marked: bool, raw: bool = False) -> tuple[np.ndarray, list[int], list[str]]:
    """Scores of all lines of a block's rows, the line at which each row begins, and the lines. If ``raw``, roles of rows aren't looked at and any line may begin a turn.

    A row begins a turn, of which its role is the marker. If ``marked``, markers in the text are seen and taken off; on a first
    line only where the row's role is unknown or the same. Where a later line has one, all later lines of the row may begin turns;
    a text without is one turn, as it was given.
    """
    marks, edges, seen, begins, bodies = [], [], [], [], []
    for r in rows:
        begins.append(len(marks))
        role = named(r[3]) if marked and not raw else -1
        split = [marker(line) if marked else (-1, line) for line in (r[4] or "").split("\n")]
        free = raw or any(m >= 0 for m, _ in split[1:])
        for k, (mark, body) in enumerate(split):
            if not k and role >= 0:
                mark, body = role, body if mark == role else (r[4] or "").split("\n")[0]
            marks.append(mark)
            edges.append(-1 if raw else 1 if not k else -1 if free else 0)
            seen.append(features(body))
            bodies.append(body)
    return model.scores(np.array(marks), np.array(edges), np.array(seen)), begins, bodies


def with_roles(conversations: DataFrame, model: RoleModel, raw: bool = False) -> DataFrame:
    """One row per distinct row of (conv_id, turn, role, text): these, ``role_pred``, ``role_unmarked`` (from line features alone), ``n_lines``, ``rendered``, ``n_turns``, ``begins``.

    Rows are in the order of ``turn``; role is the marker of a row's first line, which may be null or unknown. A text may hold
    further turns: ``rendered`` has all ``n_turns`` of them, ``role_pred`` is the first one's role.

    With ``raw`` the rows are pieces of one raw transcript a conversation: roles aren't looked at, a row may go on with the turn before (``begins`` is false), and the
    ``rendered`` of a conversation's rows, put together in order, are its canonical turns, so that no row holds a whole conversation.

    Repeated rows count once; a null text is empty. Rows without conv_id or turn are conversations of their own. Very long texts are one row's, and a
    conversation of any number of rows is dealt over blocks. Other columns aren't read; an empty table gives no rows.
    """
    spark = conversations.sparkSession
    ship(spark)
    scratch = Scratch(spark)
    rows = conversations.select(F.col("conv_id").cast("long"), F.col("turn").cast("long"), F.col("role").cast("string"), F.col("text").cast("string")).dropDuplicates()
    whole = F.col("conv_id").isNotNull() & F.col("turn").isNotNull()
    names = ["_conv", "turn", "role", "text"]
    own = F.md5(F.concat_ws(":", *(F.coalesce(F.col(c).cast("string"), F.lit("~")) for c in ("conv_id", "turn", "role", "text"))))
    rows = rows.select(F.when(whole, F.col("conv_id").cast("string")).otherwise(F.concat(F.lit("row-"), own)).alias("_conv"), "turn", "role", "text", "conv_id")
    # blocks by place in the order of all rows, so that none has more rows, however many share a turn
    rows = scratch.keep(number_rows(scratch, rows, names, "_at").withColumn("_block", F.floor(F.col("_at") / BLOCK_TURNS)).drop("_at"))
    order = ["_conv", "_block", "turn", "role", "text"]
    several = rows.groupBy("_conv").agg(F.min("_block").alias("a"), F.max("_block").alias("b")).filter("a <> b").select("_conv")

    def matrices(batches):
        for g in _groups(batches, 2):
            m = [model.block(_lines(g, model, marked, raw)[0]).tobytes() for marked in (True, False)]
            yield pa.RecordBatch.from_arrays([pa.array([g[0][0]]), pa.array([g[0][1]], pa.int64()), *(pa.array([x], pa.binary()) for x in m)], ["_conv", "_block", "m", "u"])

    matrix = lambda x: np.frombuffer(x).reshape(N + 1, N)

    def chain(batches):
        """States at the ends of blocks, of a whole conversation or of a part with known ends (m_in, m_out, u_in, u_out, more)."""
        for g in _groups(batches, 2):
            paths = []
            for j, entry, leave in ((3, g[0][5], g[0][6]), (4, g[0][7], g[0][8])):
                best, back = matrix(g[0][j])[entry], []  # the last row is the start's
                for r in g[1:]:
                    via = best[:, None] + matrix(r[j])[:N]
                    back.append(via.argmax(axis=0))
                    best = via.max(axis=0)
                path = [int(best.argmax()) if leave < 0 else leave]
                for b in reversed(back):
                    path.append(int(b[path[-1]]))
                paths.append([entry, *path[::-1]])  # the state before each block, then its last
            m, u = paths
            more = [1] * (len(g) - 1) + [g[0][9]]
            cols = [[r[0] for r in g], [r[2] for r in g], m[:-1], m[1:], u[:-1], u[1:], more]
            yield pa.RecordBatch.from_arrays([pa.array(c, pa.int64() if k else pa.string()) for k, c in enumerate(cols)], ["_conv", "_block", "m_in", "m_out", "u_in", "u_out", "more"])

    def fold(batches):
        """The matrices of parts of CHAIN blocks."""
        for g in _groups(batches, 2):
            out = []
            for j in (3, 4):
                best = matrix(g[0][j])
                for r in g[1:]:
                    best = (best[:, :, None] + matrix(r[j])[None, :N]).max(axis=1)
                out.append(best.tobytes())
            yield pa.RecordBatch.from_arrays([pa.array([g[0][0]]), pa.array([g[0][1]], pa.int64()), *(pa.array([x], pa.binary()) for x in out)], ["_conv", "_block", "m", "u"])

    states = "m_in long, m_out long, u_in long, u_out long, more long"

    def ends_of(parts: DataFrame) -> DataFrame:
        """(_conv, _block, states) of blocks with their matrices; conversations of more than CHAIN blocks are chained by parts first."""
        dealt = parts.withColumn("_part", F.floor(F.col("_block") / CHAIN))
        many = scratch.keep(dealt.groupBy("_conv").agg(F.min("_part").alias("a"), F.max("_part").alias("b")).filter("a <> b").select("_conv"))
        known = None
        if not many.isEmpty():
            large = dealt.join(many, "_conv", "left_semi").select("_conv", "_part", "_block", "m", "u")
            above = scratch.keep(large.repartition("_conv", "_part").sortWithinPartitions("_conv", "_part", "_block").mapInArrow(fold, "_conv string, _block long, m binary, u binary"))
            known = ends_of(above).withColumnRenamed("_block", "_part")
        cols = ["_conv", "_part", "_block", "m", "u", "m_in", "m_out", "u_in", "u_out", "more"]
        if known is not None:
            dealt = dealt.join(known, ["_conv", "_part"], "left").na.fill(-1, ["m_in", "m_out", "u_in", "u_out"]).na.fill(0, ["more"])
        else:
            dealt = dealt.withColumns({c: F.lit(0 if c == "more" else -1).cast("long") for c in cols[5:]})
        # a conversation that isn't cut counts as one part
        cut = dealt.join(many.withColumn("_cut", F.lit(True)), "_conv", "left").withColumn("_part", F.when(F.col("_cut"), F.col("_part")).otherwise(0).cast("long"))
        return scratch.keep(cut.select(*cols).repartition("_conv", "_part").sortWithinPartitions("_conv", "_part", "_block").mapInArrow(chain, f"_conv string, _block long, {states}"))

    def decode(batches):
        for g in _groups(batches, 2):
            out, turns, begun, pieces = [], [], [], []
            for marked, entry, leave in ((True, g[0][6], g[0][7]), (False, g[0][8], g[0][9])):
                scores, begins, bodies = _lines(g, model, marked, raw)
                path = model.path(scores, entry, leave)
                out.append([ROLES[path[k] % len(ROLES)] for k in begins])
                if marked:
                    ends = [*begins[1:], len(bodies)]
                    turns = [_turns(path[a:b], bodies[a:b]) for a, b in zip(begins, ends, strict=True)]
                    opens = (path < len(ROLES)) | ((np.arange(len(path)) == 0) & (entry < 0))
                    begun = [bool(opens[k]) for k in begins]
                    if raw:
                        piece = [_piece(path[k], bodies[k], opens[k], entry < 0 and not k) for k in range(len(path))]
                        pieces = ["".join(piece[a:b]) for a, b in zip(begins, ends, strict=True)]
                        if not g[0][10]:
                            pieces[-1] += "\n<|end|>\n"
                    else:
                        pieces = ["".join(render(*x) for x in t) for t in turns]
            cols = [([r[5] for r in g], pa.int64()), ([r[2] for r in g], pa.int64()), ([r[3] for r in g], pa.string()), (out[0], pa.string()), (out[1], pa.string()), ([(r[4] or "").count("\n") + 1 for r in g], pa.int64())]
            cols += [(pieces, pa.string()), ([len(t) for t in turns], pa.int64()), (begun, pa.bool_())]
            yield pa.RecordBatch.from_arrays([pa.array(c, k) for c, k in cols], ["conv_id", "turn", "role", "role_pred", "role_unmarked", "n_lines", "rendered", "n_turns", "begins"])

    in_order = lambda df, cols: df.select(*cols).repartition("_conv", "_block").sortWithinPartitions(*order)
    blocks = scratch.keep(in_order(rows.join(several, "_conv", "left_semi"), order).mapInArrow(matrices, "_conv string, _block long, m binary, u binary"))
    known = rows.join(ends_of(blocks), ["_conv", "_block"], "left").na.fill(-1, ["m_in", "m_out", "u_in", "u_out"]).na.fill(0, ["more"])
    made = in_order(known, [*order, "conv_id", "m_in", "m_out", "u_in", "u_out", "more"]).mapInArrow(decode, "conv_id long, turn long, role string, role_pred string, role_unmarked string, n_lines long, rendered string, n_turns long, begins boolean")
    return scratch.settle(made)
