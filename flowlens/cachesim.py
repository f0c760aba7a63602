"""A multi-level cache over access traces, exact LRU within each set."""

from __future__ import annotations

from collections import OrderedDict, deque
from collections.abc import Iterator
from itertools import groupby, repeat

import pandas as pd
from pyspark.sql import Column, DataFrame
from pyspark.sql import functions as F

from flowlens.machines import LEVELS, Level
from flowlens.plans import release, ship, written, written_in_turn

LINE = 256 << 10
#: Bytes of accesses that the published capacities are taken to be made for (ours): `scale` shrinks them for smaller traces.
PUBLISHED_BYTES = 3_000_000_000_000


def scale(acc: DataFrame) -> float:
    """What capacities are multiplied with for a trace, so that hit shares don't depend on how large the tables are."""
    return (acc.agg(F.sum("len")).first()[0] or 0) / PUBLISHED_BYTES


def lru(lines: list, slots: int, held: OrderedDict | None = None) -> list[bool]:
    """Hit or miss of each reference under least-recently-used with ``slots`` lines. ``held`` is what the cache holds, and is changed."""
    held = OrderedDict() if held is None else held
    out = []
    for x in lines:
        hit = x in held
        out.append(hit)
        if hit:
            held.move_to_end(x)
        elif slots > 0:
            held[x] = None
            if len(held) > slots:
                held.popitem(last=False)
    return out


def _marker(slots: int, group: list[str]):
    """Marks references as hits or misses. They come set by set, each in time order, so only the lines that a set holds are in memory."""
    def run(batches: Iterator[pd.DataFrame]) -> Iterator[pd.DataFrame]:
        now, held = None, OrderedDict()
        for pdf in batches:
            hits = []
            for g, key in zip(pdf[group].itertuples(index=False, name=None), pdf["key"].tolist(), strict=True):
                if g != now:
                    now, held = g, OrderedDict()
                hits += lru([key], slots, held)
            yield pdf.assign(hit=hits).drop(columns="_set")

    return run


def references(acc: DataFrame, line: int = LINE, node: Column | None = None) -> DataFrame:
    """One row per cache line of an access: task, node, file, line, its bytes, time and order."""
    last = F.greatest(F.col("off"), F.col("off") + F.col("len") - 1)
    df = acc.withColumn("line", F.explode(F.sequence(F.expr(f"off div {line}"), F.floor(last / line).cast("bigint"))))
    size = F.least(F.col("off") + F.col("len"), (F.col("line") + 1) * line) - F.greatest(F.col("off"), F.col("line") * line)
    n = node if node is not None else F.lit(0)
    return df.select("task", n.cast("int").alias("node"), "file", "line", size.cast("bigint").alias("bytes"), "ts", "seq", F.concat_ws(":", "file", F.col("line").cast("string")).alias("key"))


def run(refs: DataFrame, levels: tuple[Level, ...] = LEVELS, line: int = LINE, factor: float = 1.0, sets: int = 16, by: tuple[str, ...] = ()) -> DataFrame:
    """``refs`` with ``served``: the level that had the line, or `origin`.

    Each level sees the misses of the one before, in time order, per scope and set; a line is filled into every level above its hit.
    A set is a group of its own, so a cluster-wide cache is spread over ``sets`` tasks; ``sets=1`` is one exact LRU. ``factor`` scales capacities. ``by`` keeps
    scenarios apart.
    """
    scope = {"task": ["task"], "node": ["node"], "cluster": []}
    ship(refs.sparkSession)
    left, done = refs, None
    for lv in levels:
        n = 1 if lv.scope == "task" else sets
        slots = max(1, int(lv.capacity * factor / line / n))
        keyed = left.withColumn("_set", F.pmod(F.xxhash64("key"), F.lit(n)).cast("int"))
        group = [*by, *scope[lv.scope], "_set"]

        schema = ", ".join(f"{f.name} {f.dataType.simpleString()}" for f in left.schema) + ", hit boolean"
        in_order = keyed.repartition(*group).sortWithinPartitions(*group, "ts", "task", "seq", "key", "bytes")
        got = written(in_order.mapInPandas(_marker(slots, group), schema))
        served = got.filter("hit").drop("hit").withColumn("served", F.lit(lv.name))
        done = served if done is None else done.unionByName(served)
        left = got.filter("not hit").drop("hit")
    return done.unionByName(left.withColumn("served", F.lit("origin")))


#: Marks references that are still to go through the caches.
OPEN = -(1 << 40)


def _sieve(levels: list[tuple[int, bool]], first: int, group: str, nodes: bool, last: bool):
    """Passes references, sorted by ``group`` and time, through ``levels``: (slots, whether all nodes share it), the first of them number ``first``.

    Gives the misses on, unless these levels are the ``last``, and one row per level with what it served: its `_at` is -1 - level, its `seq` their number.
    """
    def run(batches):
        import numpy as np
        import pyarrow as pa

        now, own, shared, sums, schema, t, missed = object(), {}, [], {}, None, 0, first + len(levels)

        def add(level: int, n: int, size: int) -> None:
            had = sums.get(level, (0, 0))
            sums[level] = had[0] + n, had[1] + size

        def whole(b):
            """Groups that lie within a batch and need no cache: without a line twice nothing hits, and with no more lines than slots each repeat does."""
            codes = lambda c: b.column(c).dictionary_encode().indices.fill_null(-1).to_numpy(zero_copy_only=False).astype("int64")
            g = codes(group)
            start = np.flatnonzero(np.r_[True, g[1:] != g[:-1]]) if len(g) else np.zeros(0, "int64")
            size = np.diff(np.r_[start, len(g)])
            run_of = np.repeat(np.arange(len(start)), size)
            new = np.zeros(len(g), bool)
            new[np.unique(run_of * (len(g) + 1) + codes("key"), return_index=True)[1]] = True
            lines = np.bincount(run_of[new], minlength=len(start))
            quick = (lines == size) | (lines <= levels[0][0])
            quick[:1] = quick[-1:] = False
            quick &= np.bincount(run_of, (b.column("_at").to_numpy(zero_copy_only=False) < 0), len(start)) == 0
            by = np.where(quick[run_of], np.where(new, missed, first), OPEN)
            return by, b.filter(pa.array(by == OPEN))

        for b in batches:
            schema = b.schema
            by, some = (np.full(b.num_rows, OPEN), b) if nodes else whole(b)
            served = []
            columns = some.column("_at"), some.column(group), some.column("key"), some.column("node").fill_null(-(1 << 31))
            at, of, key_of, scope = (c.to_numpy(zero_copy_only=False).tolist() for c in columns)  # to_pylist takes many times as long
            for s, g, node, key in zip(at, of, scope if nodes else repeat(None), key_of):
                if s < 0:
                    served.append(s)
                    continue
                if g != now:
                    now, own, shared = g, {}, [({}, deque()) if common else None for _, common in levels]
                chain = own.get(node)
                if chain is None:
                    chain = own[node] = [(k, *(({}, deque()) if held is None else held), slots) for k, (held, (slots, _)) in enumerate(zip(shared, levels), first)]
                t += 1
                use = key, t
                for k, held, uses, slots in chain:  # held: the last use of each line; uses: all of them in time order, those before a line's last one too
                    uses.append(use)
                    if key in held:
                        held[key] = t
                        if len(uses) > 2 * slots + 64:
                            live = [u for u in uses if held.get(u[0]) == u[1]]
                            uses.clear()
                            uses.extend(live)
                        served.append(k)
                        break
                    held[key] = t
                    while len(held) > slots:
                        old, at_t = uses.popleft()
                        if held.get(old) == at_t:
                            del held[old]
                else:
                    served.append(missed)
            by[by == OPEN] = served
            size = b.column("bytes").to_numpy(zero_copy_only=False)
            for k in np.unique(by[by >= 0]).tolist():
                if k < missed or last:
                    add(k, int((by == k).sum()), int(size[by == k].sum()))
            for i in np.flatnonzero(by < 0).tolist():
                add(-1 - int(by[i]), b.column("seq")[i].as_py(), int(size[i]))
            if not last:
                yield b.filter(pa.array(by == missed))
        if sums:
            done = {"_at": [-1 - k for k in sums], "seq": [n for n, _ in sums.values()], "bytes": [x for _, x in sums.values()]}
            yield pa.RecordBatch.from_arrays([pa.array(done[f.name], f.type) if f.name in done else pa.nulls(len(sums), f.type) for f in schema], schema=schema)

    return run


def totals(refs: DataFrame, levels: tuple[Level, ...] = LEVELS, line: int = LINE, factor: float = 1.0, sets: int = 16, turns: int = 1) -> list[tuple[str, int, int]]:
    """(served, n_refs, bytes): what `run` says of the same references, summed on the way, so that no row is written twice.

    Levels of one kind that follow each other take one shuffle: those of tasks go task by task, in ``turns``, those of nodes and the cluster set by set, with
    the lines of all nodes in time order. A level that the cluster shares has one task per set, as in `run`.
    """
    ship(refs.sparkSession)
    left, first, tables = refs.select("task", "node", "ts", "seq", "key", "bytes", F.lit(0).alias("_at")), 0, []
    schema = ", ".join(f"{f.name} {f.dataType.simpleString()}" for f in left.schema)
    for of_tasks, some in groupby(levels, lambda x: x.scope == "task"):
        some = list(some)
        n, last = 1 if of_tasks else sets, first + len(some) == len(levels)
        sieve = _sieve([(max(1, int(x.capacity * factor / line / n)), x.scope != "node") for x in some], first, "task" if of_tasks else "_at", not of_tasks, last)
        one = any(x.scope == "cluster" for x in some)

        def step(mine: Column, left=left, of_tasks=of_tasks, n=n, sieve=sieve, one=one) -> DataFrame:
            if of_tasks:
                dealt = left.filter(mine).repartition("task").sortWithinPartitions("task", "ts", "seq", "key", "bytes")
            else:
                rows = left.withColumn("_at", F.when(F.col("_at") < 0, F.col("_at")).otherwise(F.pmod(F.xxhash64("key"), F.lit(n)).cast("int")))
                dealt = rows.repartitionById(n, F.greatest("_at", F.lit(0))) if one else rows.repartition("_at", "node")
                dealt = dealt.sortWithinPartitions("_at", "ts", "task", "seq", "key", "bytes")
            return dealt.mapInArrow(sieve, schema)

        if last:
            left = step(F.lit(True))
        else:
            left = written_in_turn(step, "task", turns if of_tasks else 1)
            tables.append(left)
        first += len(some)
    names = [*(x.name for x in levels), "origin"]
    found = [(names[-1 - r["_at"]], r["n"], r["b"]) for r in left.groupBy("_at").agg(F.sum("seq").alias("n"), F.sum("bytes").alias("b")).collect()]  # a row per level
    release(*tables)
    return found


def level_bytes(served: DataFrame, by: tuple[str, ...] = ()) -> DataFrame:
    """References, bytes and share of bytes that each level served."""
    return shares(_summed(served, by), by)


def _summed(served: DataFrame, by: tuple[str, ...]) -> DataFrame:
    return served.groupBy(*by, "served").agg(F.count(F.lit(1)).alias("n_refs"), F.sum("bytes").cast("bigint").alias("bytes"))


def shares(per: DataFrame, by: tuple[str, ...] = ()) -> DataFrame:
    """`level_bytes` of the sums (``by``, served, n_refs, bytes)."""
    tot = per.groupBy(*by).agg(F.sum("bytes").alias("_all"))
    j = per.join(tot, list(by)) if by else per.crossJoin(F.broadcast(tot))
    return j.select(*by, "served", "n_refs", "bytes", F.round(F.col("bytes") / F.col("_all"), 6).alias("share"))


def times(served: DataFrame, levels: tuple[Level, ...] = LEVELS, origin_bw: int = 125_000_000, origin_us: int = 50_000, by: tuple[str, ...] = ()) -> DataFrame:
    """Seconds per level: bytes over bandwidth and a latency per reference."""
    return seconds(_summed(served, by), levels, origin_bw, origin_us, by)


def seconds(sums: DataFrame, levels: tuple[Level, ...] = LEVELS, origin_bw: int = 125_000_000, origin_us: int = 50_000, by: tuple[str, ...] = ()) -> DataFrame:
    """`times` of the sums (``by``, served, n_refs, bytes)."""
    spark = sums.sparkSession
    lv = spark.createDataFrame([(x.name, x.bandwidth, x.latency_us) for x in levels] + [("origin", origin_bw, origin_us)], "served string, bw bigint, us bigint")
    return sums.join(F.broadcast(lv), "served").select(*by, "served", F.round(F.col("bytes") / F.col("bw") + F.col("n_refs") * F.col("us") / 1e6, 6).alias("seconds"))


def reuse_probability(tasks: Column, drawn: Column, files: Column) -> Column:
    """Chance that one of the files a task draws is drawn by another task too, when each of ``tasks`` draws ``drawn`` of ``files``."""
    return 1 - F.pow(1 - drawn / files, tasks - 1)


def expected_distinct(tasks: Column, drawn: Column, files: Column) -> Column:
    """Expected number of distinct files that all tasks draw."""
    return files * (1 - F.pow(1 - drawn / files, tasks))
