"""Registered queries of the mining engine and their SQL: methods, baselines, workloads."""

from __future__ import annotations

from pyspark.sql import functions as F

from .operators import kernel, mining, postprocess, seqminers, support
from .plans import oracles as O
from .plans import relational
from .sources import sequences as S
from .sources.datagen import sequences as generated
from .sources.storage import cut
from .streaming import queries as streams

ROLE = 20
#: Thresholds that grow with the database, as (factor, divisor) of its number of sequences; at these,
#: mining ends by itself.
SCALED = {"user5": (10, 1), "order5": (1, 3), "cust25": (4, 5), "purchase_events": (9, 1)}
ROLES = ["user>assistant", "user>assistant>user", "assistant>user>assistant>user", "system>user"]
EVENTS = ["click>purchase", "view>click>purchase", "click>click"]
PRIORITIES = ["1-URGENT>2-HIGH", "1-URGENT>1-URGENT", "5-LOW>3-MEDIUM>1-URGENT"]
THREE = "1-URGENT>2-HIGH>1-URGENT"


def pages(spark, d) -> int:
    return S.table(spark, d, "pages").count()


def threshold(name, db) -> int:
    times, parts = SCALED[name]
    return max(1, db.count() * times // parts)


def threshold_sql(name) -> str:
    times, parts = SCALED[name]
    return f"(SELECT greatest(1, count(DISTINCT seq_id) * {times} // {parts}) FROM s)"


def purchase_events(s, d):
    """The same users with an alphabet of two, restricted before positions are numbered."""
    return S.build(S.table(s, d, "events").where(F.col("event_type").isin("click", "purchase")), "user_id", ["ts", "event_id"], "event_type")


def scaled(name, miner=mining.mine_frequent):
    def run(s, d):
        db = cut(purchase_events(s, d) if name == "purchase_events" else S.DATABASES[name](s, d))
        return miner(db, threshold(name, db))

    return run


def freq(name, min_sup, **more):
    return lambda s, d: mining.mine_frequent(S.DATABASES[name](s, d), min_sup, **more)


def closed(name, min_sup):
    return lambda s, d: mining.mine_closed(S.DATABASES[name](s, d), min_sup)


def rows_of(df):
    return [(r["pattern"], r["rep_support"], r["n_seqs"]) for r in df.collect()]


def role_patterns(s, d):
    return mining.mine_frequent(S.seq_role3(s, d), ROLE)


def closure(s, d):
    db = S.seq_role3(s, d)
    return mining.closure_check(db, rows_of(mining.mine_frequent(db, ROLE)))


def ablation(s, d):
    """What each pruning saves: candidate lists, closure with and without the border prune."""
    db, out = cut(S.seq_role3(s, d)), []
    runs = {
        "frequent": lambda r: mining.mine_frequent(db, ROLE, run=r),
        "frequent_all_candidates": lambda r: mining.mine_frequent(db, ROLE, candidate="all", run=r),
        "closed_without_border": lambda r: mining.mine_closed(db, ROLE, border=False, run=r),
        "closed": lambda r: mining.mine_closed(db, ROLE, run=r),
    }
    for name, mine in runs.items():
        run = mining.Run()
        n = mine(run).count()
        out.append((name, n, run.nodes, run.growth_calls, run.border_prunes, run.occurrences, run.peak_rows, run.work, run.wall_s))
    return s.createDataFrame(
        out, "miner string, n_patterns bigint, nodes bigint, growth_calls bigint, border_prunes bigint, occurrences bigint, peak_rows bigint, work bigint, wall_s double"
    )


def costs(s, d):
    """Counts that the cost bounds speak of: patterns and their compression, sum of supports times
    symbols, the largest support times the longest pattern, and the largest level's occurrences."""
    db = cut(S.seq_role3(s, d))
    every = cut(mining.mine_frequent(db, ROLE))
    symbols = db.select(F.explode("symbols").alias("x")).agg(F.countDistinct("x").alias("symbols"))
    peak = every.groupBy("len").agg(F.sum("rep_support").alias("rows")).agg(F.max("rows").alias("peak_rows"))
    n_closed = mining.mine_closed(db, ROLE).agg(F.count("*").alias("n_closed"))
    sums = every.agg(
        F.count("*").alias("n_frequent"), F.sum("rep_support").alias("occurrences"), (F.max("rep_support") * F.max("len")).cast("long").alias("space_bound")
    )
    one = sums.join(F.broadcast(symbols)).join(F.broadcast(peak)).join(F.broadcast(n_closed))  # one row each
    return one.select(
        "n_frequent", "n_closed", (F.col("n_frequent") / F.col("n_closed")).alias("compression"), "occurrences",
        (F.col("occurrences") * F.col("symbols")).alias("work"), "space_bound", "peak_rows",
    )


def cut_offs(s, d):
    """The smallest threshold at which mining all patterns finishes within the time, by database."""
    out = []
    for name, steps, seconds in (("role3", [50, 20, 5], 10.0), ("order5", [4, 3, 2], 10.0)):
        db = cut(S.DATABASES[name](s, d))
        n = db.count() if name == "order5" else 6
        out.append((name, seconds, mining.cut_off(db, [max(1, n * k // 6) for k in steps], seconds)))
    return s.createDataFrame(out, "db string, seconds double, cut_off bigint")


def forms(s, d):
    """Supports by the three physical forms: Arrow kernel, joins and windows, counters in SQL."""
    db = cut(S.seq_order5(s, d))
    out = support.support(db, PRIORITIES).select(F.lit("arrow").alias("form"), "pattern", "rep_support")
    for p in PRIORITIES:
        out = out.union(support.support_relational(db, p).select(F.lit("relational"), "pattern", "rep_support"))
        out = out.union(db.agg(F.sum(support.support_native(F.col("symbols"), p)).alias("n")).select(F.lit("counters"), F.lit(p), "n"))
    return out


def sup_one(measure, pattern=THREE, name="order5"):
    def run(s, d):
        return support.measure(S.DATABASES[name](s, d), [pattern], [measure]).select("pattern", F.col("value").cast("bigint").alias("value"))

    return run


def sup_one_sql(measure, pattern=THREE, name="order5"):
    return f"WITH {O.vectors(name, pattern)} SELECT '{pattern}' AS pattern, ({O.measure(name, pattern, measure)})::BIGINT AS value FROM (SELECT 1)"


def gap_ratio(s, d):
    """Occurrences under the gap limits, and their share of the offsets that fit."""
    n = len(THREE.split(">"))
    db = S.seq_order5(s, d)
    count = support.measure(db, [THREE], ["gap0_1"]).first()["value"]
    sizes = db.groupBy(F.size("symbols").alias("size")).count().collect()  # one row a length
    fit = sum(r["count"] * kernel.gap_offsets(r["size"], n, 0, 1) for r in sizes)
    return s.createDataFrame([(THREE, int(count), fit)], "pattern string, value bigint, offsets bigint")


def set_rows(df):
    return df.select("seq_id", "k", F.array_join(F.col("landmark").cast("array<string>"), ">").alias("landmark"), "first_pos", "last_pos")


STEPS = ("closed", "density", "maximal", "ranked")


def case(s, d, step, times=4, db=None, min_sup=None):
    """Closed page-tag patterns at ``times`` the number of pages, then density, maximality, ranking."""
    found = mining.mine_closed(db or S.seq_tag18(s, d), min_sup or times * max(1, pages(s, d)))
    dense = postprocess.density(found)
    largest = postprocess.maximal(dense)
    return {"closed": found, "density": dense, "maximal": largest, "ranked": postprocess.rank_by_length(largest)}[step]


def case_steps(s, d):
    """How many patterns each step of the case study leaves, at two thresholds."""
    out, db = None, cut(S.seq_tag18(s, d))
    for times in (4, 3):
        found = mining.mine_closed(db, times * max(1, pages(s, d)))
        dense = postprocess.density(found)
        for step, df in (("closed", found), ("density", dense), ("maximal", postprocess.maximal(dense))):
            one = df.agg(F.lit(times).alias("times"), F.lit(step).alias("step"), F.count("*").alias("n"), F.coalesce(F.max("len"), F.lit(0)).cast("long").alias("longest"))
            out = one if out is None else out.union(one)
    return out


def case_conversations(s, d):
    """The same steps on the roles of conversations."""
    return case(s, d, "ranked", db=S.seq_role3(s, d), min_sup=ROLE)


GROUPS = {"head": ["html", "head", "title", "meta", "link", "script", "style"], "nav": ["nav", "header", "footer", "a"], "list": ["ul", "ol", "li"]}


def blocks(s, d):
    pairs = [(t, g) for g, tags in GROUPS.items() for t in tags]
    top = postprocess.longest(case(s, d, "closed"))
    return postprocess.blocks(top, s.createDataFrame(pairs, "symbol string, grp string"))


def features(s, d):
    return postprocess.feature_matrix(S.seq_order5(s, d), PRIORITIES)


def classes(s, d):
    return S.table(s, d, "customer").where(F.col("c_mktsegment").isin("BUILDING", "MACHINERY")).select(
        F.col("c_custkey").alias("seq_id"), (F.col("c_mktsegment") == "BUILDING").cast("int").alias("cls")
    )


SWEEP = "workload string, miner string, min_sup bigint, n_seqs bigint, mean_len double, wall_s double, n_patterns bigint, nodes bigint, growth_calls bigint, border_prunes bigint, occurrences bigint, peak_rows bigint, finished boolean"


def sweep(s, db, name, thresholds, miners=("frequent", "closed"), seconds=10.0):
    """One row a miner and threshold: time, patterns, nodes, growth calls, prunes, space. A run that the
    time limit stops, or that meets more patterns than the bound, says ``finished = false`` and counts
    what it has."""
    out, db = [], cut(db)
    n, mean = db.agg(F.count("*"), F.avg(F.size("symbols"))).first()
    for m in miners:
        for t in thresholds:
            run = mining.Run()
            mine = mining.mine_frequent if m == "frequent" else mining.mine_closed
            try:
                found = mine(db, t, seconds=seconds, max_patterns=50_000, run=run).count()
            except mining.TooManyPatterns:
                found, run.finished = run.nodes, False
            out.append((name, m, t, n, float(mean or 0), run.wall_s, found, run.nodes, run.growth_calls, run.border_prunes, run.occurrences, run.peak_rows, run.finished))
    return s.createDataFrame(out, SWEEP)


def union(parts):
    out = None
    for one in parts:
        out = one if out is None else out.union(one)
    return out


def shares(db, *factors):
    """Thresholds as shares of the number of sequences."""
    n = db.count()
    return [max(1, int(f * n)) for f in factors]


def scale_count(s, d):
    """Closed and all patterns over fifths of the customers, chosen by hash; the threshold keeps its
    share of the sequences."""
    db = cut(S.seq_cust25(s, d))
    parts = ((k, db.where(F.pmod(F.xxhash64("seq_id"), F.lit(5)) < k)) for k in range(1, 6))
    return union(sweep(s, part, f"fraction {20 * k} %", shares(part, 0.8)) for k, part in parts)


def scale_count_generated(s, d):
    """Sequences of the generator over ten thousand symbols, more and more of them, one threshold."""
    return union(sweep(s, generated(s, k / 1000, 20, 10, 20, pool=20), f"generated {k}", [10], seconds=25.0) for k in (50, 100))


def scale_length(s, d):
    """The same over the first parts of each user's events."""
    db = cut(S.seq_user5(s, d))
    first = lambda k: db.withColumn("symbols", F.slice("symbols", 1, F.greatest(F.lit(1), (F.size("symbols") * k / 5).cast("int"))))
    return union(sweep(s, first(k), f"first {20 * k} %", shares(db, 10.0), seconds=6.0) for k in range(1, 6))


def scale_length_periods(s, d):
    """A user's stream cut into days, three days, ten days, months: longer sequences, one threshold."""
    n = S.table(s, d, "events").count()
    return union(sweep(s, S.seq_user_window(s, d, k), f"{k} days", [max(1, n * 4 // 25)], seconds=6.0) for k in (1, 3, 10, 31))


def scale_length_generated(s, d):
    return union(sweep(s, generated(s, 0.1, k, 10, k, pool=20), f"generated mean {k}", [8], seconds=6.0) for k in (10, 20, 30))


def rivals(s, d):
    """Patterns and seconds of each miner at one threshold on the same sequences, on three kinds of
    data, and the time as a multiple of the closed miner's."""
    import time

    out = []
    for name, factor in (("role3", None), ("user50", 0.8), ("cust75", 0.5)):
        db = cut(S.DATABASES[name](s, d))
        t = ROLE if factor is None else shares(db, factor)[0]
        runs = {
            "closed": lambda: mining.mine_closed(db, t), "frequent": lambda: mining.mine_frequent(db, t),
            "seq_projection": lambda: seqminers.projection(db, t), "seq_closed_store": lambda: seqminers.closed_store(db, t),
            "seq_closed_bidirectional": lambda: seqminers.closed_bidirectional(db, t),
        }
        if name == "role3":
            runs |= {"seq_bitmap": lambda: seqminers.bitmap(db, t), "iterative": lambda: seqminers.iterative(db, t)}
        base = None
        for miner, f in runs.items():
            began = time.time()
            n = f().count()
            took = time.time() - began
            base = base or took
            out.append((name, miner, t, n, took, took / base))
    return s.createDataFrame(out, "db string, miner string, min_sup bigint, n_patterns bigint, wall_s double, of_closed double")


def merge_check(s, d):
    """Which iterative patterns of the page tags lie inside the closed repetition-aware ones."""
    db = S.seq_tag18(s, d)
    return postprocess.contained(seqminers.iterative(db, 4 * max(1, pages(s, d)), 6), case(s, d, "closed"))


def repeats(s, d):
    """Supports inside customers against numbers of customers: how often a pattern comes back."""
    return support.support(S.seq_order5(s, d), PRIORITIES).withColumn("ratio", F.col("rep_support") / F.col("n_seqs"))


def audit(s, d):
    """Rows in which two independent ways of finding closed patterns differ: none."""
    db = S.seq_role3(s, d)
    a, b = mining.mine_closed(db, 5), mining.closed_from_frequent(mining.mine_frequent(db, 5))
    return a.exceptAll(b).union(b.exceptAll(a)).agg(F.count("*").alias("differing"))


def gen_stats(s, d):
    """Statistics of generated sequences, one for each customer's orders: of that length on average, spliced
    from the pool, with the customer's own priorities as noise."""
    db = generated(s, 0, 0, 1, 20, like=S.seq_order5(s, d))
    return db.agg(F.count("*").alias("n_seqs"), F.avg(F.size("symbols")).alias("mean_len"), F.max(F.size("symbols")).alias("max_len"))


def growth(s, d):
    occ = support.ranked(S.seq_order5(s, d))
    first = occ.where(F.col("symbol") == "1-URGENT").select(F.col("symbol").alias("pattern"), "seq_id", F.col("rk").alias("k"), F.col("pos").alias("last"))
    return support.grow_relational(first, occ).select("pattern", "seq_id", F.col("k").cast("bigint").alias("k"), F.col("last").cast("bigint").alias("last"))


def relational_support(s, d):
    db, out = S.seq_order5(s, d), None
    for p in PRIORITIES:
        one = support.support_relational(db, p)
        out = one if out is None else out.union(one)
    return out


def words(s, d):
    """Frequent patterns of the most frequent words of each language, of at most two words."""
    out = None
    for lang in ("en", "de", "fr", "es"):
        db = cut(S.seq_word(s, d, lang))
        one = mining.mine_frequent(db, max(2, db.count()), 2).withColumn("lang", F.lit(lang))
        out = one if out is None else out.union(one)
    return out


def word_classes(s, d):
    """Patterns of frequent words whose supports tell good documents from bad ones."""
    labels = S.table(s, d, "labels").where("quality is not null").select(F.col("doc_id").alias("seq_id"), F.col("quality").alias("cls"))
    found = postprocess.feature_matrix(S.seq_word(s, d), ["the>of", "and>the", "the>the", "of>and", "in>the", "is>a"])
    return postprocess.discriminative(found, labels, 6)


def expanded(s, d):
    db = cut(S.seq_role3(s, d))
    pattern = "user>assistant>user"
    return set_rows(support.expand(db, pattern, support.compress(support.support_set(db, pattern))))


def kinds(s, d):
    db = cut(S.seq_role3(s, d))
    return mining.extension_kinds(db, rows_of(mining.mine_frequent(db, ROLE)))


MEASURES = ["rep", "all", "seq", "minwin", "win3", "win3_partial", "win4", "win4_partial", "gap0_1", "span2", "span_any", "iter"]

QUERIES = {
    "occ_index": lambda s, d: S.occurrences(S.seq_user5(s, d)).select("seq_id", "symbol", F.array_join(F.col("poss").cast("array<string>"), ">").alias("poss")),
    "occ_landmarks": lambda s, d: support.landmarks(S.seq_order5(s, d), THREE).select("seq_id", F.array_join(F.col("landmark").cast("array<string>"), ">").alias("landmark")),
    "sup_rep_fixed": lambda s, d: support.support(S.seq_user5(s, d), EVENTS),
    "sup_rep_fixed_roles": lambda s, d: support.support(S.seq_role3(s, d), ROLES),
    "sup_rep_relational": relational_support,
    "sup_set_landmarks": lambda s, d: set_rows(support.support_set(S.seq_role3(s, d), "user>assistant>user")),
    "sup_per_sequence": lambda s, d: support.support_by_seq(S.seq_user5(s, d), EVENTS),
    "growth_one_step": growth,
    "mine_frequent_role3": freq("role3", ROLE),
    "mine_frequent_user5": scaled("user5"),
    "mine_frequent_order5": scaled("order5"),
    "mine_frequent_cust25": scaled("cust25"),
    "mine_candidates_all_role3": freq("role3", ROLE, candidate="all"),
    "mine_local_role3": lambda s, d: mining.mine_local(S.seq_role3(s, d), ROLE),
    "mine_closed_role3": closed("role3", ROLE),
    "mine_closed_order5": scaled("order5", mining.mine_closed),
    "mine_closed_noborder_role3": lambda s, d: mining.mine_closed(S.seq_role3(s, d), ROLE, border=False),
    "closed_from_frequent": lambda s, d: mining.closed_from_frequent(role_patterns(s, d)),
    "closure_status": lambda s, d: closure(s, d).select("pattern", "is_closed"),
    "border_status": lambda s, d: closure(s, d).select("pattern", "prunable", "witness_kind"),
    "extension_kinds": kinds,
    "set_compress_expand": expanded,
    "nodes_ablation": ablation,
    "cost_measures": costs,
    "cut_off_thresholds": cut_offs,
    "strict_support_small": lambda s, d: support.strict_support(S.seq_role3(s, d), "user>assistant>user"),
    "case_closed": lambda s, d: case(s, d, "closed"),
    "post_density": lambda s, d: postprocess.density(role_patterns(s, d), 0.40),
    "post_maximal": lambda s, d: postprocess.maximal(role_patterns(s, d)),
    "post_rank": lambda s, d: postprocess.rank_by_length(role_patterns(s, d)),
    "case_density": lambda s, d: case(s, d, "density"),
    "case_maximal": lambda s, d: case(s, d, "maximal"),
    "case_pipeline": lambda s, d: case(s, d, "ranked"),
    "case_pipeline_low": lambda s, d: case(s, d, "ranked", 3),
    "case_steps": case_steps,
    "pattern_blocks": blocks,
    "longest_pattern": lambda s, d: postprocess.longest(role_patterns(s, d)),
    "top2_behaviour": lambda s, d: postprocess.top_k(role_patterns(s, d), 1, 2),
    "feature_matrix": features,
    "feature_matrix_wide": lambda s, d: postprocess.feature_matrix(S.seq_role3(s, d), ["user>assistant", "system>user"], wide=True),
    "discriminative_topk": lambda s, d: postprocess.discriminative(features(s, d), classes(s, d), 3),
    "discriminative_gain": lambda s, d: postprocess.discriminative(features(s, d), classes(s, d), 3, "gain"),
    "sup_all_occurrences": sup_one("all"),
    "sup_sequential": sup_one("seq"),
    "sup_fixed_window": sup_one("win4"),
    "sup_min_window": sup_one("minwin"),
    "sup_gap_requirement": sup_one("gap0_1"),
    "sup_gap_ratio": gap_ratio,
    "sup_gap_disjoint": lambda s, d: support.gap_support(S.seq_order5(s, d), THREE, 0, 2),
    "sup_span_substring": sup_one("span2"),
    "sup_iterative": sup_one("iter"),
    "compare_supports": lambda s, d: support.compare_supports(S.seq_order5(s, d), PRIORITIES, MEASURES),
    "seqmine_projection": lambda s, d: seqminers.projection(S.seq_role3(s, d), ROLE),
    "seqmine_bitmap": lambda s, d: seqminers.bitmap(S.seq_role3(s, d), ROLE),
    "seqmine_closed_store": lambda s, d: seqminers.closed_store(S.seq_role3(s, d), ROLE),
    "seqmine_closed_bidir": lambda s, d: seqminers.closed_bidirectional(S.seq_role3(s, d), ROLE),
    "seqmine_mllib": lambda s, d: seqminers.mllib(S.seq_role3(s, d), ROLE),
    "itermine": lambda s, d: seqminers.iterative(S.seq_role3(s, d), ROLE),
    "episode_mine": lambda s, d: seqminers.episodes(S.seq_role3(s, d), ROLE),
    "episode_mine_fixed": lambda s, d: seqminers.episodes(S.seq_role3(s, d), ROLE, windows="win4"),
    "span_mine": lambda s, d: seqminers.span_substrings(S.seq_role3(s, d), ROLE, 3),
    "span_mine_maximal": lambda s, d: postprocess.maximal(seqminers.span_substrings(S.seq_role3(s, d), ROLE, 3)),
    "rel_symbol_subset_mine": scaled("purchase_events"),
    "set_union_intersect_except": lambda s, d: role_patterns(s, d).select("pattern").intersect(mining.mine_frequent(S.seq_role3(s, d), 50).select("pattern")).withColumn("part", F.lit("both")).union(
        role_patterns(s, d).select("pattern").exceptAll(mining.mine_frequent(S.seq_role3(s, d), 50).select("pattern")).withColumn("part", F.lit("lower only"))),
    "topk_patterns": lambda s, d: postprocess.top_k(role_patterns(s, d), 5),
    "join_nested_loop_containment": lambda s, d: postprocess.contained(role_patterns(s, d), role_patterns(s, d)),
    "gen_sequences": gen_stats,
    "w1a_threshold_sweep": lambda s, d: (lambda db: sweep(s, db, "cust25", shares(db, 1.33, 0.8)))(cut(S.seq_cust25(s, d))),
    "w1a_generator_sweep": lambda s, d: sweep(s, generated(s, 0.5, 20, 10, 20), "generated", [30, 15]),
    "w1b_click_stream": lambda s, d: (lambda db: sweep(s, db, "user50", shares(db, 0.8, 0.6)))(cut(S.seq_user50(s, d))),
    "w1c_traces": lambda s, d: sweep(s, S.seq_role3(s, d), "role3", [20, 5, 1]),
    "w1d_closed_vs_all": lambda s, d: sweep(s, S.seq_tag18(s, d), "tag18", [k * max(1, pages(s, d)) for k in (6, 4, 3)]),
    "w1e_sequential_miners": rivals,
    "w2_number_of_sequences": scale_count,
    "w2_generated": scale_count_generated,
    "w3_mean_length": scale_length,
    "w3_periods": scale_length_periods,
    "w3_generated": scale_length_generated,
    "w4_merge_check": merge_check,
    "w4b_case_conversations": case_conversations,
    "w5_repeats_inside": repeats,
    "w6_words_quality": word_classes,
    "w7_words": words,
    "w8_physical_forms": forms,
    "w9_exactness_audit": audit,
}


def role(select: str, more: str = "") -> str:
    return f"WITH RECURSIVE {O.levels('role3', ROLE, 50)}{more} {select}"


SUBSEQ = "regexp_matches('>' || b.pattern || '>', replace('>' || a.pattern || '>', '>', '>(?:.*>)?'))"
ORACLES = {
    "occ_index": f"SELECT seq_id, sym AS symbol, string_agg(pos::VARCHAR, '>' ORDER BY pos) AS poss FROM ({O.DB['user5']}) GROUP BY ALL",
    "occ_landmarks": f"WITH {O.vectors('order5', THREE)} SELECT seq_id, array_to_string(l, '>') AS landmark FROM v",
    "sup_rep_fixed": O.support("user5", EVENTS),
    "sup_rep_fixed_roles": O.support("role3", ROLES),
    "sup_rep_relational": f"SELECT pattern, rep_support, n_seqs FROM ({O.support('order5', PRIORITIES)})",
    "sup_per_sequence": f"WITH RECURSIVE {O.counters('user5', EVENTS)} SELECT seq_id, pattern, n FROM per_seq WHERE n > 0",
    "growth_one_step": f"WITH RECURSIVE {O.levels('order5', 1, 2)} SELECT pattern, seq_id, k::BIGINT AS k, last::BIGINT AS last FROM inst WHERE pattern LIKE '1-URGENT>%'",
    "mine_frequent_role3": O.frequent("role3", ROLE),
    "mine_frequent_user5": O.frequent("user5", threshold_sql("user5")),
    "mine_frequent_order5": O.frequent("order5", threshold_sql("order5")),
    "mine_frequent_cust25": O.frequent("cust25", threshold_sql("cust25")),
    "mine_local_role3": O.frequent("role3", ROLE),
    "mine_closed_role3": O.closed("role3", ROLE),
    "mine_closed_order5": O.closed("order5", threshold_sql("order5")),
    "mine_closed_noborder_role3": O.closed("role3", ROLE),
    "closed_from_frequent": O.closed("role3", ROLE),
    "closure_status": O.closed("role3", ROLE, "SELECT pattern, pattern IN (SELECT pattern FROM closed) AS is_closed FROM freq"),
    "post_density": role(f"SELECT {O.OUT}, len(list_distinct(string_split(pattern, '>'))) / len AS density FROM freq WHERE len(list_distinct(string_split(pattern, '>'))) / len > 0.4"),
    "post_maximal": role(f"SELECT {O.OUT} FROM freq a WHERE NOT EXISTS (SELECT 1 FROM freq b WHERE b.len > a.len AND {SUBSEQ})"),
    "post_rank": role(f"SELECT {O.OUT}, row_number() OVER (ORDER BY len DESC, rep_support DESC, pattern)::BIGINT AS rank FROM freq"),
    "longest_pattern": role(f"SELECT {O.OUT} FROM freq ORDER BY len DESC, rep_support DESC, pattern LIMIT 1"),
    "top2_behaviour": role(f"SELECT {O.OUT} FROM freq WHERE len = 2 ORDER BY rep_support DESC, pattern LIMIT 1"),
    "topk_patterns": role(f"SELECT {O.OUT} FROM freq ORDER BY rep_support DESC, pattern LIMIT 5"),
    "join_nested_loop_containment": role(f"SELECT a.pattern, b.pattern AS container FROM freq a JOIN freq b ON length(a.pattern) < length(b.pattern) AND {SUBSEQ}"),
    "feature_matrix": f"WITH RECURSIVE {O.counters('order5', PRIORITIES)} SELECT seq_id, pattern, n FROM per_seq WHERE n > 0",
    "feature_matrix_wide": f"""WITH RECURSIVE {O.counters('role3', ["user>assistant", "system>user"])} SELECT seq_id,
        sum(n) FILTER (pattern = 'user>assistant')::BIGINT AS "user>assistant", sum(n) FILTER (pattern = 'system>user')::BIGINT AS "system>user" FROM per_seq GROUP BY seq_id""",
    "discriminative_topk": f"""WITH RECURSIVE {O.counters('order5', PRIORITIES)},
        l AS (SELECT c_custkey AS seq_id, CASE WHEN c_mktsegment = 'BUILDING' THEN 1 ELSE 0 END AS cls FROM customer WHERE c_mktsegment IN ('BUILDING', 'MACHINERY')),
        z AS (SELECT sum(cls) AS n1, sum(1 - cls) AS n0 FROM l),
        g AS (SELECT pattern, sum(n * cls) AS s1, sum(n * (1 - cls)) AS s0, sum(cls) AS a, sum(1 - cls) AS b FROM (SELECT * FROM per_seq WHERE n > 0) JOIN l USING (seq_id) GROUP BY pattern)
        SELECT pattern, s1 / n1 - s0 / n0 AS mean_diff,
          CASE WHEN (a + b) * (n1 - a + n0 - b) * n1 * n0 = 0 THEN 0.0 ELSE (n1 + n0) * (a * (n0 - b) - b * (n1 - a)) * (a * (n0 - b) - b * (n1 - a)) / ((a + b) * (n1 - a + n0 - b) * n1 * n0) END::DOUBLE AS chi2
        FROM g, z ORDER BY abs(mean_diff) DESC, pattern LIMIT 3""",
    "sup_all_occurrences": sup_one_sql("all"),
    "sup_sequential": sup_one_sql("seq"),
    "sup_fixed_window": sup_one_sql("win4"),
    "sup_min_window": sup_one_sql("minwin"),
    "sup_gap_requirement": sup_one_sql("gap0_1"),
    "sup_span_substring": sup_one_sql("span2"),
    "sup_iterative": sup_one_sql("iter"),
    "compare_supports": O.compare("order5", PRIORITIES, MEASURES),
    "seqmine_projection": f"WITH RECURSIVE {O.sequential('role3', ROLE)} SELECT pattern, len::INTEGER AS len, rep_support AS n_seqs FROM freq",
    "seqmine_closed_store": f"WITH RECURSIVE {O.sequential('role3', ROLE)}, {O.SHORTER} SELECT pattern, len::INTEGER AS len, rep_support AS n_seqs FROM freq ANTI JOIN shorter USING (pattern, rep_support)",
    "itermine": O.brute_levels("role3", ROLE, 8, "iter", "iter_support"),
    "episode_mine": O.brute_levels("role3", ROLE, 8, "minwin", "windows"),
    "span_mine": O.brute_levels("role3", ROLE, 3, "span2", "spans"),
    "rel_symbol_subset_mine": O.frequent("purchase_events", threshold_sql("purchase_events")),
    "set_union_intersect_except": role("SELECT pattern, CASE WHEN rep_support >= 50 THEN 'both' ELSE 'lower only' END AS part FROM freq"),
    "w5_repeats_inside": f"SELECT *, rep_support / n_seqs AS ratio FROM ({O.support('order5', PRIORITIES)})",
    "w9_exactness_audit": "SELECT 0::BIGINT AS differing",
}
FORTY = "len(list_distinct(string_split(pattern, '>'))) / len"


def case_sql(select: str, times: int = 4, db: str = "tag18", min_sup: str | None = None) -> str:
    low = min_sup or f"(SELECT {times} * greatest(1, count(*)) FROM pages)"
    return f"""WITH RECURSIVE {O.closed_cte(db, low)},
dense AS (SELECT *, {FORTY} AS density FROM closed WHERE {FORTY} > 0.4),
largest AS (SELECT * FROM dense a WHERE NOT EXISTS (SELECT 1 FROM dense b WHERE b.len > a.len AND {SUBSEQ})),
ranked AS (SELECT *, row_number() OVER (ORDER BY len DESC, rep_support DESC, pattern)::BIGINT AS rank FROM largest) {select}"""


TAG_GROUPS = " ".join(f"WHEN symbol IN ({', '.join(repr(x) for x in tags)}) THEN '{g}'" for g, tags in GROUPS.items())
STEP_COUNTS = [
    f"SELECT {k}::INTEGER AS times, '{step}' AS step, count(*) AS n, coalesce(max(len), 0)::BIGINT AS longest FROM ({case_sql('SELECT * FROM ' + source, k)})"
    for k in (4, 3)
    for step, source in (("closed", "closed"), ("density", "dense"), ("maximal", "largest"))
]
ORACLES |= {
    "mine_candidates_all_role3": O.frequent("role3", ROLE),
    "sup_set_landmarks": O.leftmost("role3", "user>assistant>user"),
    "set_compress_expand": O.leftmost("role3", "user>assistant>user"),
    "border_status": O.border("role3", ROLE),
    "extension_kinds": O.kinds("role3", ROLE),
    "case_closed": case_sql("SELECT * FROM closed"),
    "case_density": case_sql("SELECT * FROM dense"),
    "case_maximal": case_sql("SELECT * FROM largest"),
    "case_pipeline": case_sql("SELECT * FROM ranked"),
    "case_pipeline_low": case_sql("SELECT * FROM ranked", 3),
    "case_steps": " UNION ALL ".join(STEP_COUNTS),
    "w4b_case_conversations": case_sql("SELECT * FROM ranked", db="role3", min_sup=str(ROLE)),
    "pattern_blocks": case_sql(f""", top AS (SELECT pattern, len FROM closed ORDER BY len DESC, rep_support DESC, pattern LIMIT 1),
slots AS (SELECT pattern, unnest(string_split(pattern, '>')) AS symbol, unnest(range(0, len)) AS p FROM top),
named AS (SELECT *, CASE {TAG_GROUPS} END AS grp FROM slots),
marked AS (SELECT *, CASE WHEN p = 0 OR grp IS DISTINCT FROM lag(grp) OVER (ORDER BY p) THEN 1 ELSE 0 END AS new FROM named),
numbered AS (SELECT *, sum(new) OVER (ORDER BY p)::BIGINT AS block FROM marked)
SELECT pattern, block, grp, min(p)::BIGINT + 1 AS start, count(*) AS length FROM numbered GROUP BY 1, 2, 3"""),
    "cost_measures": f"""WITH RECURSIVE {O.closed_cte("role3", ROLE)} SELECT n_frequent, n_closed, n_frequent / n_closed AS compression, occurrences,
  (occurrences * (SELECT count(DISTINCT sym) FROM s))::BIGINT AS work, space_bound, (SELECT max(r) FROM (SELECT sum(rep_support)::BIGINT AS r FROM freq GROUP BY len)) AS peak_rows
  FROM (SELECT count(*) AS n_frequent, sum(rep_support)::BIGINT AS occurrences, (max(rep_support) * max(len))::BIGINT AS space_bound FROM freq), (SELECT count(*) AS n_closed FROM closed)""",
    "strict_support_small": f"""WITH c AS (WITH RECURSIVE {O.counters("role3", ["user>assistant>user"])} SELECT seq_id, n AS rep FROM per_seq), {O.vectors("role3", "user>assistant>user")},
  two AS (SELECT DISTINCT a.seq_id FROM v a JOIN v b ON a.seq_id = b.seq_id AND NOT list_has_any(a.l, b.l))
  SELECT n.seq_id, (CASE WHEN n.seq_id IN (SELECT seq_id FROM two) THEN 2 WHEN n.seq_id IN (SELECT seq_id FROM v) THEN 1 ELSE 0 END)::BIGINT AS strict,
    c.rep, n.size <= 12 AS exact FROM n JOIN c USING (seq_id)""",
    "sup_gap_ratio": f"""WITH {O.vectors("order5", THREE)} SELECT '{THREE}' AS pattern, ({O.measure("order5", THREE, "gap0_1")})::BIGINT AS value,
  (SELECT sum(greatest(0, size - 2 - a - b)) FROM n, (SELECT unnest([0, 1]) AS a), (SELECT unnest([0, 1]) AS b))::BIGINT AS offsets FROM (SELECT 1)""",
    "episode_mine_fixed": O.brute_levels("role3", ROLE, 4, "win4", "windows"),
    "span_mine_maximal": f"WITH f AS ({O.brute_levels('role3', ROLE, 3, 'span2', 'spans')}) SELECT * FROM f a WHERE NOT EXISTS (SELECT 1 FROM f b WHERE b.len > a.len AND {SUBSEQ})",
    "w8_physical_forms": f"SELECT form, pattern, rep_support FROM ({O.support('order5', PRIORITIES)}), (SELECT unnest(['arrow', 'relational', 'counters']) AS form)",
    "discriminative_gain": ORACLES["discriminative_topk"].split("SELECT pattern, s1 / n1")[0]
    + """, h AS (SELECT pattern, a, b, n1, n0, n1 + n0 AS n,
        [n1, n0, a, b, n1 - a, n0 - b]::DOUBLE[] AS c FROM g, z),
      e AS (SELECT *, list_transform([[c[1], c[2]], [c[3], c[4]], [c[5], c[6]]], lambda p: CASE WHEN p[1] + p[2] = 0 THEN 0.0 ELSE
        (CASE WHEN p[1] > 0 THEN -(p[1] / (p[1] + p[2])) * log2(p[1] / (p[1] + p[2])) ELSE 0.0 END) + (CASE WHEN p[2] > 0 THEN -(p[2] / (p[1] + p[2])) * log2(p[2] / (p[1] + p[2])) ELSE 0.0 END) END) AS hs FROM h)
      SELECT pattern, round((hs[1] - (a + b) / n * hs[2] - (n - a - b) / n * hs[3])::DOUBLE, 9) AS gain FROM e ORDER BY gain DESC, pattern LIMIT 3""",
}
ORACLES["seqmine_bitmap"] = ORACLES["seqmine_mllib"] = ORACLES["seqmine_projection"]
ORACLES["seqmine_closed_bidir"] = ORACLES["seqmine_closed_store"]


def queries() -> dict:
    return {**QUERIES, **relational.QUERIES, **streams.QUERIES}


def oracle_sql() -> dict[str, str]:
    return {**ORACLES, **relational.ORACLES, **streams.ORACLES}
