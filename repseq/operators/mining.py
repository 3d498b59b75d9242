"""Frequent and closed repetition-aware patterns, level by level.

Level d + 1 counts every (pattern of level d, symbol) pair. A task walks each sequence down the
tree of surviving patterns once, so occurrence sets live only on that walk (depth-first memory
inside a sequence, breadth-first over the database), and returns one partial count for each pair.
What moves is those counts. The tree of one level is broadcast; ``max_patterns`` bounds it.
"""

from __future__ import annotations

import time
from dataclasses import dataclass, field
from itertools import product

import pyarrow as pa
from pyspark import StorageLevel
from pyspark.sql import DataFrame
from pyspark.sql import functions as F

from . import kernel

RESULT = "pattern string, len int, rep_support bigint, n_seqs bigint"
PARTIAL = 200_000  # patterns whose counts a task holds before it passes them on


class TooManyPatterns(RuntimeError):
    """More patterns than ``max_patterns``: raise the threshold, cap the length, or raise the bound."""


@dataclass
class Run:
    """What a mining run did."""

    nodes: int = 0
    growth_calls: int = 0
    border_prunes: int = 0
    occurrences: int = 0  # sum of the nodes' supports
    peak_rows: int = 0  # the largest level's
    work: int = 0  # sum of supports times symbols
    levels: list = field(default_factory=list)
    finished: bool = True
    wall_s: float = 0.0


def tree_of(patterns: list[str]) -> dict:
    root: dict = {}
    for p in patterns:
        node = root
        for s in p.split(">"):
            node = node.setdefault(s, {})
        node[None] = p
    return root


def count_children(db: DataFrame, tree: dict, alphabet: set[str], candidate: str) -> DataFrame:
    """``(pattern, n, seqs, calls)`` partial sums of every child of the tree's leaves."""
    shared = db.sparkSession.sparkContext.broadcast((tree, alphabet))

    def run(batches):
        tree, alphabet = shared.value
        n: dict[str, int] = {}
        seqs: dict[str, int] = {}
        calls = 0

        def packet(calls):
            keys = list(n)
            return pa.RecordBatch.from_arrays(
                [
                    pa.array([*keys, ""], pa.string()),
                    pa.array([n[k] for k in keys] + [0], pa.int64()),
                    pa.array([seqs[k] for k in keys] + [0], pa.int64()),
                    pa.array([0] * len(keys) + [calls], pa.int64()),
                ],
                names=["pattern", "n", "seqs", "calls"],
            )

        for batch in batches:
            for symbols in batch.column(0).to_pylist():
                if len(n) > PARTIAL:  # partial counts leave before they fill the worker
                    yield packet(0)
                    n.clear()
                    seqs.clear()
                occ = {s: p for s, p in kernel.index_lists(symbols).items() if s in alphabet}
                stack = [(tree, None)]
                while stack:
                    node, lasts = stack.pop()
                    for s, child in node.items():
                        if s is not None:
                            poss = occ.get(s)
                            if poss is not None:
                                grown = poss if lasts is None else kernel.grow_list(lasts, poss)
                                calls += lasts is not None
                                if grown:
                                    stack.append((child, grown))
                            continue
                        for x, poss in occ.items():
                            if candidate == "suffix" and poss[-1] <= lasts[0]:
                                continue
                            calls += 1
                            k = len(kernel.grow_list(lasts, poss))
                            if k:
                                name = f"{child}>{x}"
                                n[name] = n.get(name, 0) + k
                                seqs[name] = seqs.get(name, 0) + 1
        yield packet(calls)

    parts = db.select("symbols").mapInArrow(run, "pattern string, n bigint, seqs bigint, calls bigint")
    return parts.groupBy("pattern").agg(F.sum("n").alias("n"), F.sum("seqs").alias("seqs"), F.sum("calls").alias("calls"))


def first_level(db: DataFrame, min_sup: int, most: int = 1_000_000) -> list[tuple[str, int, int]]:
    """Frequent symbols; more than ``most`` are an error before they reach the driver."""
    one = db.select("seq_id", F.explode("symbols").alias("s")).groupBy("s").agg(
        F.count("*").alias("n"), F.countDistinct("seq_id").alias("seqs")
    )
    rows = one.where(F.col("n") >= min_sup).limit(most + 1).collect()
    if len(rows) > most:
        raise TooManyPatterns(f"over {most} symbols")
    return [(r[0], r[1], r[2]) for r in rows]


def checked(min_sup: int) -> None:
    if int(min_sup) != min_sup or min_sup < 1:
        raise ValueError("min_sup is a whole number of occurrences, at least 1")


def levels(db: DataFrame, min_sup: int, max_len: int | None, max_patterns: int, candidate: str, seconds: float | None, act, run: Run):
    """Walks the levels; act(patterns of a level) returns those to grow."""
    began = time.time()
    db = db.persist(StorageLevel.MEMORY_AND_DISK)
    try:
        now = first_level(db, min_sup, max_patterns)
        alphabet = {p for p, _, _ in now}
        total, depth = 0, 1
        while now:
            total += len(now)
            run.nodes += len(now)
            run.levels.append(len(now))
            rows_now = sum(n for _, n, _ in now)
            run.occurrences += rows_now
            run.peak_rows = max(run.peak_rows, rows_now)
            run.work += rows_now * len(alphabet)
            if total > max_patterns:
                raise TooManyPatterns(f"over {max_patterns} patterns at length {depth}")
            kept = act(db, now, depth)
            if not kept:
                break
            if max_len and depth >= max_len:  # patterns left to grow: longer ones are not looked for
                run.finished = False
                break
            if seconds and time.time() - began > seconds:
                run.finished = False
                break
            counted = count_children(db, tree_of([p for p, _, _ in kept]), alphabet, candidate)
            rows = counted.where((F.col("n") >= min_sup) | (F.col("pattern") == "")).limit(max_patterns + 2).collect()
            run.growth_calls += sum(r["calls"] for r in rows)
            now = [(r["pattern"], r["n"], r["seqs"]) for r in rows if r["pattern"]]
            depth += 1
    finally:
        db.unpersist()
        run.wall_s = time.time() - began


def frame(db: DataFrame, rows: list[tuple[str, int, int]]) -> DataFrame:
    data = [(p, p.count(">") + 1, n, s) for p, n, s in sorted(rows)]
    return db.sparkSession.createDataFrame(data, RESULT)


def mine_frequent(
    db: DataFrame,
    min_sup: int,
    max_len: int | None = None,
    max_patterns: int = 200_000,
    candidate: str = "suffix",
    seconds: float | None = None,
    run: Run | None = None,
) -> DataFrame:
    """All patterns with ``rep_support >= min_sup``: ``(pattern, len, rep_support, n_seqs)``.

    candidate: 'suffix' tries only symbols that occur behind a sequence's first last position,
    'all' tries each of its symbols."""
    checked(min_sup)
    out: list = []
    levels(db, min_sup, max_len, max_patterns, candidate, seconds, lambda _, now, depth: out.extend(now) or now, run or Run())
    return frame(db, out)


def mine_local(db: DataFrame, min_sup: int, max_len: int | None = None) -> DataFrame:
    """The same patterns in depth-first order in one task, for a database that fits one."""
    checked(min_sup)

    def work(table):
        seqs = [kernel.index_lists(s) for s in table["symbols"].to_pylist()]
        out = []

        def visit(prefix, states):
            for x in sorted({x for i, _ in states for x in seqs[i]}):
                nxt = [(i, seqs[i][x] if lasts is None else kernel.grow_list(lasts, seqs[i][x])) for i, lasts in states if x in seqs[i]]
                nxt = [(i, g) for i, g in nxt if g]
                n = sum(len(g) for _, g in nxt)
                if n >= min_sup:
                    out.append((">".join([*prefix, x]), len(prefix) + 1, n, len(nxt)))
                    if not max_len or len(prefix) + 1 < max_len:
                        visit([*prefix, x], nxt)

        visit([], [(i, None) for i in range(len(seqs))])
        cols = list(zip(*out)) if out else [[], [], [], []]
        return pa.table(
            {"pattern": pa.array(cols[0], pa.string()), "len": pa.array(cols[1], pa.int32()), "rep_support": pa.array(cols[2], pa.int64()), "n_seqs": pa.array(cols[3], pa.int64())}
        )

    return db.select("symbols", F.lit(1).alias("one")).groupBy("one").applyInArrow(work, RESULT)


# ---------------------------------------------------------------- closedness


def extension_votes(db: DataFrame, patterns: list[tuple[str, int, int]], contains_only: bool = False) -> DataFrame:
    """``(pattern, gap, symbol, seqs, border)``: extensions of each pattern (one symbol more, at a
    gap from 0 in front to len behind) whose count agrees in every supporting sequence.

    Supports add over sequences and no extension has more than the pattern in any of them, so one
    disagreeing sequence refutes an extension: a task intersects the agreeing ones as it goes.
    border: the extension's last positions are nowhere right of the pattern's. contains_only: the
    same for the number of supporting sequences."""
    given = db.sparkSession.sparkContext.broadcast(tree_of([p for p, _, _ in patterns]))

    def run(batches):
        alive: dict[str, dict] = {}
        seen: dict[str, int] = {}

        def vote(name: str, p: list[str], prefixes: list[list[int]], occ: dict) -> None:
            own = prefixes[-1]
            n = len(own)
            seen[name] = seen.get(name, 0) + 1
            need = 1 if contains_only else n
            if name in alive:
                tries = list(alive[name])
            else:
                tries = [(j, x) for x, poss in occ.items() if len(poss) >= need for j in range(len(p) + 1)]
            agreed = {}
            for j, x in tries:
                poss = occ.get(x)
                if poss is None or len(poss) < need:
                    continue
                # The prefix's own set is grown by the new symbol, then by the rest, while it is large enough.
                lasts = poss if j == 0 else kernel.grow_list(prefixes[j - 1], poss)
                for s in p[j:]:
                    if len(lasts) < need:
                        break
                    lasts = kernel.grow_list(lasts, occ[s])
                if len(lasts) >= need:
                    border = len(lasts) == n and all(a <= b for a, b in zip(lasts, own))
                    agreed[j, x] = border and alive.get(name, {}).get((j, x), True)
            alive[name] = agreed

        for batch in batches:
            for symbols in batch.column(0).to_pylist():
                occ = kernel.index_lists(symbols)
                stack = [(given.value, [], [])]
                while stack:
                    node, p, prefixes = stack.pop()
                    for s, child in node.items():
                        if s is None:
                            vote(child, p, prefixes, occ)
                            continue
                        poss = occ.get(s)
                        if poss is None:
                            continue
                        grown = kernel.grow_list(prefixes[-1], poss) if prefixes else poss
                        if grown:
                            stack.append((child, [*p, s], [*prefixes, grown]))
        rows = [(name, j, x, seen[name], b) for name, found in alive.items() for (j, x), b in found.items()]
        cols = list(zip(*rows)) if rows else [[]] * 5
        kinds = [pa.string(), pa.int32(), pa.string(), pa.int64(), pa.bool_()]
        yield pa.RecordBatch.from_arrays([pa.array(c, k) for c, k in zip(cols, kinds)], names=["pattern", "gap", "symbol", "seqs", "border"])

    votes = db.select("symbols").mapInArrow(run, "pattern string, gap int, symbol string, seqs bigint, border boolean")
    return votes.groupBy("pattern", "gap", "symbol").agg(F.sum("seqs").alias("seqs"), F.bool_and("border").alias("border"))


def decide(db: DataFrame, patterns: list[tuple[str, int, int]], contains_only: bool = False) -> tuple[dict, dict]:
    """Witness extensions (gap, symbol), the smallest of each: for not being closed, for pruning."""
    seqs = db.sparkSession.createDataFrame([(p, s) for p, _, s in patterns], "pattern string, n_seqs bigint")
    agreed = extension_votes(db, patterns, contains_only).join(seqs, "pattern").where("seqs = n_seqs")
    best = agreed.groupBy("pattern").agg(
        F.min(F.struct("gap", "symbol")).alias("any"), F.min(F.when(F.col("border"), F.struct("gap", "symbol"))).alias("border")
    )
    rows = best.collect()  # one row a pattern of this level, which max_patterns bounds
    return {r[0]: tuple(r[1]) for r in rows}, {r[0]: tuple(r[2]) for r in rows if r[2] is not None}


def mine_closed(
    db: DataFrame,
    min_sup: int,
    max_len: int | None = None,
    border: bool = True,
    max_patterns: int = 200_000,
    seconds: float | None = None,
    run: Run | None = None,
) -> DataFrame:
    """Frequent patterns without a super-pattern of equal support (in the whole database, whatever
    ``max_len``). border: subtrees below a pattern with a border-preserving equal-support extension
    are not visited; without it the same patterns come from more nodes."""
    checked(min_sup)
    run = run or Run()
    out: list = []

    def act(db, now, depth):
        open_, prunable = decide(db, now)
        if border:
            run.border_prunes += len(prunable)
        out.extend(r for r in now if r[0] not in open_)
        return [r for r in now if not (border and r[0] in prunable)]

    levels(db, min_sup, max_len, max_patterns, "suffix", seconds, act, run)
    return frame(db, out)


def closure_check(db: DataFrame, frequent: list[tuple[str, int, int]]) -> DataFrame:
    """``(pattern, is_closed, witness_kind, witness_gap, witness_symbol, prunable)``."""
    open_, prunable = decide(db, frequent)
    rows = []
    for p, _, _ in frequent:
        gap, sym = open_.get(p, (None, None))
        m = p.count(">") + 1
        kind = None if gap is None else "prepend" if gap == 0 else "append" if gap == m else "insert"
        rows.append((p, p not in open_, kind, gap, sym, p in prunable))
    return db.sparkSession.createDataFrame(
        rows, "pattern string, is_closed boolean, witness_kind string, witness_gap int, witness_symbol string, prunable boolean"
    )


def shorter(df: DataFrame) -> DataFrame:
    """Each pattern with every pattern that lacks one of its symbols."""
    p = F.split("pattern", ">")
    return df.where("len > 1").select(
        F.explode(F.expr("transform(sequence(1, len), j -> array_join(concat(slice(split(pattern, '>'), 1, j - 1), slice(split(pattern, '>'), j + 1, len)), '>'))")).alias("pattern"),
        "rep_support",
        "n_seqs",
    )


def closed_from_frequent(frequent: DataFrame, by: str = "rep_support") -> DataFrame:
    """Closed patterns of a complete frequent set: no pattern one symbol longer has equal support."""
    return frequent.join(shorter(frequent).select("pattern", by).distinct(), ["pattern", by], "left_anti").select(*frequent.columns)


def extension_kinds(db: DataFrame, frequent: list[tuple[str, int, int]]) -> DataFrame:
    """``(pattern, kind, n)``: how many extensions of each kind (in front, inside, behind) a pattern has
    with its own support. An extension counts once a gap at which its symbol can stand."""
    given = db.sparkSession.createDataFrame([(p, s, p.count(">") + 1) for p, _, s in frequent], "pattern string, n_seqs bigint, m int")
    agreed = extension_votes(db, frequent).join(given, "pattern").where("seqs = n_seqs")
    kind = F.when(F.col("gap") == 0, "prepend").when(F.col("gap") == F.col("m"), "append").otherwise("insert")
    return agreed.groupBy("pattern", kind.alias("kind")).agg(F.count("*").alias("n"))


def brute_mine(sequences: list, min_sup: int, max_len: int) -> tuple[dict, dict]:
    """Frequent and closed patterns up to ``max_len`` by their definitions alone: supports by exhaustive
    search, closed if no longer pattern that contains it has the same support. Tiny inputs only."""
    alphabet = sorted({x for s in sequences for x in s})
    every: dict = {}
    for m in range(1, max_len + 2):
        for p in product(alphabet, repeat=m):
            n = sum(kernel.brute_support(s, p) for s in sequences)
            if n >= min_sup:
                every[p] = n
    closed = {p: n for p, n in every.items() if not any(k == n and len(q) > len(p) and kernel.contains(q, p) for q, k in every.items())}
    short = lambda d: {">".join(p): n for p, n in d.items() if len(p) <= max_len}
    return short(every), short(closed)


def cut_off(db: DataFrame, thresholds: list[int], seconds: float) -> int | None:
    """The smallest of the thresholds, tried from the largest down, at which mining all patterns
    finishes within the time."""
    best = None
    for t in sorted(thresholds, reverse=True):
        run = Run()
        try:
            mine_frequent(db, t, seconds=seconds, run=run)
        except TooManyPatterns:
            break
        if not run.finished or run.wall_s > seconds:
            break
        best = t
    return best
