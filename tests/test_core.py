"""Worked examples, invariants and brute force on hand-sized databases."""

import math
import random

import pytest
from hypothesis import given, settings
from hypothesis import strategies as st
from pyspark.sql import functions as F

from repseq.operators import kernel, mining, postprocess, seqminers, support

DBS = {
    "intro": ("AABCDABB", "ABCD"),
    "small": ("ABCABCA", "AABBCCC"),
    "run": ("ABCACBDDB", "ACDBACADD"),
}


def db(spark, *seqs):
    rows = [(i, list(s)) for i, s in enumerate(seqs, 1)]
    return spark.createDataFrame(rows, "seq_id int, symbols array<string>")


def found(df):
    return {r["pattern"].replace(">", ""): r["rep_support"] for r in df.collect()}


@pytest.mark.parametrize(
    "name,pattern,expected",
    # all, seq, win3 in/part, win4 in/part, minwin, gap0_1, span2, span any, iter, rep, strict
    [
        ("intro", "AB", [9, 2, 5, 6, 5, 9, 3, 5, 5, 9, 3, 4, 4]),
        ("intro", "CD", [2, 2, 3, 4, 4, 6, 2, 2, 2, 2, 2, 2, 2]),
        ("small", "AB", [7, 2, 5, 6, 6, 9, 3, 5, 6, 7, 3, 4, 4]),
        ("small", "ABA", [4, 1, 0, 0, 2, 2, 2, 2, 2, 3, 2, 2, 1]),
        ("small", "ABC", [16, 2, 2, 2, 4, 5, 3, 6, 5, 9, 2, 4, 4]),
        ("run", "ACB", [7, 2, 1, 1, 3, 3, 2, 2, 2, 5, 2, 3, 3]),
        ("run", "ACA", [5, 2, 1, 1, 3, 3, 3, 2, 3, 4, 3, 3, 2]),
        ("run", "AAD", [8, 2, 0, 0, 1, 1, 2, 2, 2, 6, 2, 3, 2]),
        ("run", "ABD", [8, 2, 0, 0, 1, 1, 2, 2, 2, 6, 1, 3, 3]),
    ],
)
def test_measures_of_examples(name, pattern, expected):
    names = ["all", "seq", "win3", "win3_partial", "win4", "win4_partial", "minwin", "gap0_1", "span2", "span_any", "iter", "rep"]
    got = [sum(kernel.MEASURES[m](s, pattern) for s in DBS[name]) for m in names]
    got.append(sum(kernel.strict(s, pattern) for s in DBS[name]))
    assert got == expected


def test_all_occurrences_explode():
    s = "".join(c * 2 for c in "ABCDEFGHIJKLMNOPQRSTUVWXYZ")
    assert kernel.all_occurrences(s, "ABCDEFGHIJKLMNOPQRSTUVWXYZ") == 2**26
    assert kernel.all_occurrences(s, "AB") == 4


def test_iterated_shuffle():
    assert kernel.iterated_shuffle("AABBAB", "AB") and not kernel.iterated_shuffle("ABBA", "AB")


@pytest.mark.parametrize("name,min_sup,n,nodes,closed", [
    ("run", 3, 23, 16, {"ABD": 3, "ACAD": 3, "ACB": 3, "ACD": 4, "ACDD": 3, "AD": 5, "B": 4}),
    ("small", 4, 7, 6, {"A": 5, "ABC": 4, "C": 5}),
    ("intro", 2, 20, None, {"AABB": 2, "AB": 4, "ABCD": 2}),
])
def test_mining_of_examples(spark, name, min_sup, n, nodes, closed):
    d = db(spark, *DBS[name])
    run = mining.Run()
    every = mining.mine_frequent(d, min_sup)
    assert every.count() == n
    assert found(mining.mine_closed(d, min_sup, run=run)) == closed
    assert found(mining.mine_closed(d, min_sup, border=False)) == closed
    assert found(mining.closed_from_frequent(every)) == closed
    assert found(mining.mine_local(d, min_sup)) == found(every)
    assert nodes is None or run.nodes == nodes


def test_leftmost_sets(spark):
    d = db(spark, *DBS["run"])
    rows = [(r.seq_id, r.landmark) for r in support.support_set(d, "A>C>B").collect()]
    assert sorted(rows) == [(1, [1, 3, 6]), (1, [4, 5, 9]), (2, [1, 2, 4])]
    ab = support.support_set(d, "A>B").select("seq_id", "landmark")
    assert support.is_leftmost(d, "A>B", ab) and support.is_slot_disjoint(ab) and support.is_maximal(d, "A>B", ab)
    other = spark.createDataFrame([(1, [1, 2]), (1, [4, 9]), (2, [1, 4])], ab.schema)
    assert not support.is_leftmost(d, "A>B", other)
    assert support.support_relational(d, "A>A>D").first()["rep_support"] == 3


def test_border_needs_unmoved_last_positions(spark):
    d = db(spark, *DBS["run"])
    rows = {r.pattern: r for r in mining.closure_check(d, [("A>B", 3, 2), ("A>A", 3, 2)]).collect()}
    assert not rows["A>B"].is_closed and not rows["A>B"].prunable
    assert not rows["A>A"].is_closed and rows["A>A"].prunable


def test_correspondence(spark):
    assert support.corresponds(db(spark, *DBS["small"]), "A>B", "A>B>C")


def test_degenerate(spark):
    assert mining.mine_frequent(db(spark), 1).count() == 0
    d = db(spark, "A", "AAA")
    assert found(mining.mine_frequent(d, 1)) == {"A": 4, "AA": 2, "AAA": 1}
    assert mining.mine_frequent(d, 9).count() == 0
    rows = {r.pattern: r.rep_support for r in support.support(d, ["Z", "A>A>A>A"]).collect()}
    assert rows == {"Z": 0, "A>A>A>A": 0}
    with pytest.raises(ValueError):
        mining.mine_frequent(d, 0)
    with pytest.raises(mining.TooManyPatterns):
        mining.mine_frequent(d, 1, max_patterns=1)


@settings(max_examples=80, deadline=None)
@given(st.text("ABC", max_size=9), st.text("ABC", min_size=1, max_size=4))
def test_support_against_exhaustive_search(s, p):
    vectors = kernel.landmarks(s, p)
    if len(vectors) <= 25:
        best = kernel.largest_set(vectors, False)
        assert kernel.rep(s, p) == kernel.counters(s, p) == best == len(kernel.leftmost(s, p))
        assert kernel.strict_greedy(s, p) <= kernel.strict(s, p) <= best <= kernel.all_occurrences(s, p) == len(vectors)
        assert kernel.iterative(s, p) <= best and len(kernel.minimal_windows(s, p)) <= best


def test_closed_against_definition(spark):
    rng = random.Random(5)
    for _ in range(3):
        seqs = ["".join(rng.choice("ABC") for _ in range(rng.randint(1, 8))) for _ in range(4)]
        d = db(spark, *seqs)
        every = mining.mine_frequent(d, 2)
        assert found(mining.mine_closed(d, 2)) == found(mining.closed_from_frequent(every))


def test_partitioning_does_not_matter(spark):
    d = db(spark, *DBS["run"], *DBS["small"])
    want = found(mining.mine_closed(d.repartition(1), 3))
    assert want == found(mining.mine_closed(d.repartition(7), 3))


def test_sequential_miners_agree(spark):
    d = db(spark, *DBS["run"], *DBS["small"])
    rows = [sorted(map(tuple, f(d, 2, 4).select("pattern", "n_seqs").collect())) for f in (seqminers.projection, seqminers.bitmap, seqminers.mllib)]
    assert rows[0] == rows[1] == rows[2]


def test_postprocessing(spark):
    p = spark.createDataFrame([("A>A>A>B>B", 5, 3, 1), ("A>B", 2, 4, 1), ("A>C", 2, 2, 1)], mining.RESULT)
    assert {r.pattern for r in postprocess.density(p, 0.4).collect()} == {"A>B", "A>C"}  # 2/5 is not above 0.4
    assert {r.pattern for r in postprocess.maximal(p).collect()} == {"A>A>A>B>B", "A>C"}
    assert [r.pattern for r in postprocess.rank_by_length(p).orderBy("rank").collect()] == ["A>A>A>B>B", "A>B", "A>C"]
    groups = spark.createDataFrame([("A", "x"), ("B", "y")], "symbol string, grp string")
    runs = postprocess.blocks(p.limit(1), groups).orderBy("block").collect()
    assert [(r.grp, r.length) for r in runs] == [("x", 3), ("y", 2)]


def test_streamed_chunks_equal_batch(spark, tmp_path):
    from pyspark.sql import functions as F

    from repseq.sources import sequences as S
    from repseq.streaming import counters, queries

    d = "/root/testdata/sf0.001"
    e = S.table(spark, d, "events").withColumn("ts", F.col("ts").cast("timestamp"))
    # Two files, each user's later events in the second.
    half = e.withColumn("late", F.col("ts") > F.lit("2024-01-15").cast("timestamp"))
    for k, late in enumerate((False, True)):
        half.where(F.col("late") == late).drop("late").coalesce(1).write.mode("append").parquet(str(tmp_path / "in"))
    stream = spark.readStream.schema(e.schema).option("maxFilesPerTrigger", 1).parquet(str(tmp_path / "in"))
    made = counters.layer_counters(stream, ["click>purchase"])
    rows = queries.with_conf(spark, "spark.sql.streaming.stateStore.providerClass", counters.STATE_STORE,
                             lambda: queries.finished(made, "update", counters.OUT + ", batch bigint"))
    total = rows.groupBy("user_id").agg(F.max_by("rep_support", "batch").alias("n")).agg(F.sum("n")).first()[0]
    assert total == support.support(S.seq_user5(spark, d), ["click>purchase"]).first()["rep_support"] == 148


def test_scan_prunes_columns(spark):
    from repseq.sources import sequences as S

    plan = S.seq_order5(spark, "/root/testdata/sf0.001")._jdf.queryExecution().executedPlan().toString()
    assert "o_totalprice" not in plan and plan.count("Exchange hashpartitioning") == 1


def test_a_cap_that_stops_growth_is_flagged(spark):
    d = db(spark, "AAAA", "AB")
    for cap, finished in ((2, False), (None, True)):
        for miner in (mining.mine_frequent, mining.mine_closed):
            run = mining.Run()
            miner(d, 1, cap, run=run).count()
            assert run.finished == finished


def test_closed_against_brute_force_by_definition(spark):
    rng = random.Random(7)
    for _ in range(2):
        seqs = ["".join(rng.choice("AB") for _ in range(rng.randint(2, 6))) for _ in range(3)]
        every, closed = mining.brute_mine(seqs, 2, 6)
        d = db(spark, *seqs)
        assert {r.pattern: r.rep_support for r in mining.mine_frequent(d, 2).collect()} == every
        assert {r.pattern: r.rep_support for r in mining.mine_closed(d, 2).collect()} == closed


@settings(max_examples=60, deadline=None)
@given(st.text("AB", max_size=9), st.text("AB", min_size=1, max_size=3), st.integers(0, 1), st.integers(1, 3))
def test_gap_flow_against_exhaustive_search(s, p, low, high):
    vectors = [v for v in kernel.landmarks(s, p) if all(low <= b - a - 1 <= high for a, b in zip(v, v[1:]))]
    if len(vectors) <= 20:
        best = kernel.largest_set(vectors, False)
        assert kernel.gap_exact(s, p, low, high) == best >= kernel.gap_disjoint(s, p, low, high)


def test_three_physical_forms_agree(spark):
    from pyspark.sql import functions as F

    rng = random.Random(3)
    d = db(spark, *["".join(rng.choice("ABC") for _ in range(rng.randint(1, 30))) for _ in range(20)])
    for p in ("A", "A>B", "A>B>A", "C>C>B>A"):
        want = support.support(d, [p]).first()["rep_support"]
        assert support.support_relational(d, p).first()["rep_support"] == want
        assert d.agg(F.sum(support.support_native(F.col("symbols"), p))).first()[0] == want


def test_partial_counts_leave_early(spark, monkeypatch):
    d = db(spark, *DBS["run"], *DBS["small"])
    want = found(mining.mine_frequent(d, 3))
    monkeypatch.setattr(mining, "PARTIAL", 1)
    assert found(mining.mine_frequent(d, 3)) == want
    run = mining.Run()
    mining.mine_frequent(d, 3, run=run)
    assert run.occurrences == sum(want.values()) and run.peak_rows <= run.occurrences


def test_compressed_sets_expand(spark):
    d = db(spark, *DBS["run"])
    whole = support.support_set(d, "A>C>B")
    back = support.expand(d, "A>C>B", support.compress(whole))
    assert sorted(map(tuple, back.select("seq_id", "k", "landmark").collect())) == sorted(map(tuple, whole.select("seq_id", "k", "landmark").collect()))


def test_builders_refuse_what_would_give_wrong_answers(spark):
    from repseq.sources import sequences as S

    bad = spark.createDataFrame([(1, 1, "a>b"), (1, 2, "c")], "k int, o int, s string")
    with pytest.raises(Exception, match="holds '>'"):
        S.build(bad, "k", ["o"], "s").collect()
    tied = spark.createDataFrame([(1, 1, "a"), (1, 1, "c")], "k int, o int, s string")
    with pytest.raises(ValueError, match="tie"):
        S.check_order(tied, "k", ["o"])
    S.check_order(tied, "k", ["o", "s"])


def test_late_events_take_their_place(spark, tmp_path):
    """Events that come behind later ones, but within the watermark, count as in batch; the answer is
    that of the whole order after each micro-batch."""
    import datetime

    from repseq.streaming import counters, queries

    day = lambda n: datetime.datetime(2024, 1, 1) + datetime.timedelta(hours=n)
    kind = "event_id bigint, ts timestamp, user_id bigint, event_type string"
    batches = [[(1, day(1), 7, "click"), (4, day(40), 7, "purchase")], [(2, day(2), 7, "purchase"), (3, day(30), 7, "click")], [(5, day(200), 7, "click")], [(6, day(199), 7, "purchase"), (7, day(210), 7, "purchase")]]
    for rows in batches:
        spark.createDataFrame(rows, kind).coalesce(1).write.mode("append").parquet(str(tmp_path / "in"))
    stream = spark.readStream.schema(kind).option("maxFilesPerTrigger", 1).parquet(str(tmp_path / "in"))
    made = counters.layer_counters(stream, ["click>purchase"], "3 days")
    out = queries.with_conf(spark, "spark.sql.streaming.stateStore.providerClass", counters.STATE_STORE,
                            lambda: queries.finished(made, "update", counters.OUT + ", batch bigint"))
    got = {r.batch: r.rep_support for r in out.collect() if r.user_id == 7}
    seen, want = [], {}
    for k, rows in enumerate(batches):
        seen = sorted([*seen, *rows], key=lambda r: (r[1], r[0]))
        want[k] = kernel.rep([r[3] for r in seen], ["click", "purchase"])
    assert {k: got[k] for k in want} == want


def test_generator_lengths(spark):
    from pyspark.sql import functions as F

    from repseq.sources.datagen import sequences

    d = sequences(spark, 0.4, 20, 1, 10)
    n, mean, var = d.agg(F.count("*"), F.avg(F.size("symbols")), F.var_samp(F.size("symbols"))).first()
    assert n == 400 and abs(mean - 20) < 1 and 12 < var < 30
    assert sorted(map(str, d.collect())) == sorted(map(str, sequences(spark, 0.4, 20, 1, 10).repartition(3).collect()))


def test_selection_does_not_overflow(spark):
    n = 200_000  # a product of four such numbers is beyond 64 bits
    labels = spark.range(2 * n).selectExpr("id AS seq_id", "cast(id % 2 AS int) AS cls")
    features = spark.range(n).selectExpr("id * 3 AS seq_id", "'a>b' AS pattern", "1L AS n").where(f"seq_id < {2 * n} and seq_id % 12 != 0")
    got = postprocess.discriminative(features, labels, 3).collect()
    met = [i for i in range(0, 2 * n, 3) if i % 12]
    a, b = sum(i % 2 for i in met), sum(1 - i % 2 for i in met)
    x = a * (n - b) - b * (n - a)
    assert [(r["pattern"], r["mean_diff"], r["chi2"]) for r in got] == [("a>b", a / n - b / n, 2 * n * x * x / ((a + b) * (2 * n - a - b) * n * n))]
    huge = spark.sql("SELECT 9000000000000000000L AS v").select(postprocess.product(*[F.col("v")] * 5).alias("p")).first()["p"]
    assert huge == pytest.approx(9e18**5)


def test_selection_with_an_empty_class(spark):
    labels = spark.createDataFrame([(1, 1), (2, 1)], "seq_id bigint, cls int")
    features = spark.createDataFrame([(1, "a>b", 2)], "seq_id bigint, pattern string, n bigint")
    [row] = postprocess.discriminative(features, labels, 3).collect()
    assert math.isnan(row["mean_diff"]) and row["chi2"] == 0.0
