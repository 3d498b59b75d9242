"""Relational operators around the miners: sources, builders, joins, aggregates, windows, functions."""

from __future__ import annotations

from pyspark.sql import Window as W
from pyspark.sql import functions as F

from ..functions import udfs
from ..operators import mining
from ..operators.support import support_native
from ..sources import sequences as S
from ..sources.storage import scratch
from . import oracles as O

def t(s, d, name):
    """A table, its zone-less timestamps as timestamps of the session."""
    df = S.table(s, d, name)
    return df.withColumns({c: F.col(c).cast("timestamp") for c, kind in df.dtypes if kind == "timestamp_ntz"})


TABLES = "region nation customer supplier part orders lineitem events documents embeddings pages benchmark labels conversations".split()


def scan_all(s, d):
    """Rows of every table, from Parquet footers and no column."""
    out = None
    for name in TABLES:
        one = t(s, d, name).agg(F.count("*").alias("n")).select(F.lit(name).alias("name"), "n")
        out = one if out is None else out.union(one)
    return out


def roundtrip(s, d):
    """region and nation through CSV, JSON, ORC and text, with given schemas."""
    out = None
    for name in ("region", "nation"):
        df = t(s, d, name)
        for kind in ("csv", "json", "orc"):
            path = scratch(s, f"{name}-{kind}")
            df.write.format(kind).save(path)
            back = s.read.schema(df.schema).format(kind).load(path)
            one = back.agg(F.lit(name).alias("name"), F.lit(kind).alias("format"), F.count("*").alias("n"), F.sum(df.columns[0]).cast("bigint").alias("keys"))
            out = one if out is None else out.union(one)
    return out


def partitioned(s, d):
    """Patterns in a table partitioned by length; one partition read back."""
    path = scratch(s, "patterns")
    mining.mine_frequent(S.seq_role3(s, d), 20).write.partitionBy("len").parquet(path)
    back = s.read.schema("pattern string, rep_support bigint, n_seqs bigint, len int").parquet(path)
    return back.where("len = 2").select("pattern", "len", "rep_support", "n_seqs")


def bucketed(s, d):
    """Sequences and their lengths in tables bucketed by the key, joined without an exchange."""
    import uuid

    tag = uuid.uuid4().hex[:12]
    db = S.seq_user5(s, d)
    db.write.bucketBy(8, "seq_id").sortBy("seq_id").saveAsTable(f"seqs_{tag}")
    db.select("seq_id", F.size("symbols").alias("n")).write.bucketBy(8, "seq_id").sortBy("seq_id").saveAsTable(f"sizes_{tag}")
    both = s.table(f"seqs_{tag}").join(s.table(f"sizes_{tag}"), "seq_id")
    return both.select("seq_id", F.col("n").cast("bigint").alias("n"), F.element_at("symbols", 1).alias("first_symbol"))


def symbol_lines(s, d):
    """Sequences as lines of symbols, written and read as text."""
    path = scratch(s, "lines")
    S.seq_role3(s, d).select(F.array_join("symbols", " ").alias("value")).write.text(path)
    return s.read.text(path).groupBy("value").agg(F.count("*").alias("n"))


def seq_stats(s, d):
    out = None
    for name in ("user5", "order5", "role3"):
        db = S.DATABASES[name](s, d)
        e = db.select(F.explode("symbols").alias("x")).agg(F.countDistinct("x").alias("symbols"))
        one = db.agg(F.lit(name).alias("db"), F.count("*").alias("n_seqs"), F.sum(F.size("symbols")).alias("events"), F.max(F.size("symbols")).cast("bigint").alias("longest"))
        one = one.join(F.broadcast(e))  # one row each
        out = one if out is None else out.union(one)
    return out


def asof_next(s, d):
    """For each click, the user's next purchase."""
    w = W.partitionBy("user_id").orderBy("ts", "event_id").rowsBetween(1, W.unboundedFollowing)
    nxt = F.first(F.when(F.col("event_type") == "purchase", F.col("event_id")), ignorenulls=True).over(w)
    return t(s, d, "events").select("event_id", "event_type", nxt.alias("next_purchase")).where("event_type = 'click'").drop("event_type")


def interval_pairs(s, d):
    """Clicks and purchases of a user within an hour: a band join with the hour as equal key."""
    e = t(s, d, "events").select("user_id", "event_id", "event_type", F.unix_micros("ts").alias("us"))
    hour = 3_600_000_000
    a = e.where("event_type = 'click'").withColumn("band", F.explode(F.array(F.floor(F.col("us") / hour), F.floor(F.col("us") / hour) + 1)))
    b = e.where("event_type = 'purchase'").select("user_id", F.col("event_id").alias("purchase"), F.col("us").alias("at"), F.floor(F.col("us") / hour).alias("band"))
    near = (F.col("at") > F.col("us")) & (F.col("at") <= F.col("us") + hour)
    return a.join(b, ["user_id", "band"]).where(near).select("user_id", F.col("event_id").alias("click"), "purchase")


def supporters(s, d, how):
    """Customers with, or without, two urgent orders."""
    urgent = t(s, d, "orders").where("o_orderpriority = '1-URGENT'").groupBy("o_custkey").count().where("count >= 2")
    return t(s, d, "customer").join(urgent, F.col("c_custkey") == F.col("o_custkey"), how).select("c_custkey")


def lineage(s, d):
    return S.purchases(s, d).groupBy("p_brand").agg(F.count("*").alias("n"), F.countDistinct("o_custkey").alias("customers"))


BROADCAST_ROWS = 1_500_000  # rows of two short columns that are broadcast at most; the driver holds them, too


def formed(side, how):
    """``side`` with the hint of a physical form. It is broadcast only if its rows, counted from Parquet
    footers, are few enough for the driver; a larger one is sorted and merged."""
    return side.hint("merge" if how == "broadcast" and side.count() > BROADCAST_ROWS else how)


def lineage_by(s, d, how):
    """The same lineage with each join forced to one physical form, the broadcast one by side."""
    line = t(s, d, "lineitem").select("l_orderkey", "l_partkey")
    orders = formed(t(s, d, "orders").select("o_orderkey", "o_custkey"), how)
    part = formed(t(s, d, "part").select("p_partkey", "p_brand"), how)
    rows = line.join(orders, F.col("l_orderkey") == F.col("o_orderkey")).join(part, F.col("l_partkey") == F.col("p_partkey"))
    return rows.groupBy("p_brand").agg(F.count("*").alias("n"), F.countDistinct("o_custkey").alias("customers"))


def sliding(s, d):
    """A user's events in windows of two days that start every day."""
    e = t(s, d, "events")
    two = e.groupBy("user_id", F.window("ts", "2 days", "1 day").alias("w")).agg(F.count("*").alias("n"))
    return two.select("user_id", F.unix_micros("w.start").alias("start_us"), "n")


def symbol_source(s, d):
    """Sequences written as lines of symbols and read by a data source of their own."""
    from ..sources.lines import SymbolLines

    path = scratch(s, "lines")
    S.seq_role3(s, d).select(F.array_join("symbols", " ").alias("value")).write.text(path)
    s.dataSource.register(SymbolLines)
    names = [r[0] for r in s.read.format("binaryFile").load(path).select("path").collect()]  # a row a file
    back = s.read.format("symbol_lines").option("paths", "\n".join(names)).load()
    return back.groupBy(F.array_join("symbols", ">").alias("symbols")).agg(F.count("*").alias("n"))


def outer_zero(s, d):
    """All customers with their number of orders, missing sides included."""
    n = t(s, d, "orders").groupBy("o_custkey").agg(F.count("*").alias("n"))
    both = t(s, d, "customer").select("c_custkey").join(n, F.col("c_custkey") == F.col("o_custkey"), "full")
    return both.select(F.coalesce("c_custkey", "o_custkey").alias("key"), F.coalesce("n", F.lit(0)).alias("n"))


def candidates(s, d):
    """Pairs of symbols: a dictionary against itself, five rows each."""
    sym = t(s, d, "events").select("event_type").distinct()
    return sym.select(F.col("event_type").alias("a")).crossJoin(F.broadcast(sym.select(F.col("event_type").alias("b")))).select(F.concat_ws(">", "a", "b").alias("pattern"))


def by_segment(s, d):
    o = t(s, d, "orders").select("o_custkey", "o_orderpriority")
    c = t(s, d, "customer").select("c_custkey", "c_mktsegment")
    return o.join(c, F.col("o_custkey") == F.col("c_custkey"))


def named_levels(df):
    return df.select(F.coalesce("c_mktsegment", F.lit("*")).alias("segment"), F.coalesce("o_orderpriority", F.lit("*")).alias("priority"), "n")


def approx(s, d):
    e = t(s, d, "events")
    return e.agg(F.approx_count_distinct("user_id").alias("users"), F.percentile_approx("value", 0.5).alias("median"), F.length(F.count_min_sketch("event_type", F.lit(0.01), F.lit(0.95), F.lit(1))).alias("sketch_bytes"))


def last_and_mode(s, d):
    e = t(s, d, "events")
    n = e.groupBy("user_id", "event_type").agg(F.count("*").alias("n"))
    mode = n.groupBy("user_id").agg(F.max_by("event_type", F.struct("n", "event_type")).alias("most"))
    last = e.groupBy("user_id").agg(F.max_by("event_type", F.struct("ts", "event_id")).alias("last"))
    return last.join(mode, "user_id")


def transitions(s, d):
    w = W.partitionBy("user_id").orderBy("ts", "event_id")
    e = t(s, d, "events").select("event_type", F.lead("event_type").over(w).alias("nxt")).where("nxt is not null")
    return e.groupBy("event_type", "nxt").agg(F.count("*").alias("n"))


def frames(s, d):
    w = W.partitionBy("o_custkey").orderBy("o_orderdate", "o_orderkey")
    o = t(s, d, "orders")
    return o.select("o_orderkey", F.max("o_orderkey").over(w.rowsBetween(W.unboundedPreceding, 0)).alias("running_max"), F.count("*").over(w.rowsBetween(-2, 0)).alias("last3"))


def gaps(s, d):
    """Distances between the slots of the leftmost set of click>purchase."""
    from ..operators import support

    inst = support.support_set(S.seq_user5(s, d), "click>purchase")
    return inst.select((F.col("last_pos") - F.col("first_pos")).cast("bigint").alias("gap")).groupBy("gap").agg(F.count("*").alias("n"))


def ranking(s, d):
    w = W.partitionBy("o_custkey").orderBy(F.col("o_totalprice").desc(), "o_orderkey")
    o = t(s, d, "orders")
    return o.select("o_orderkey", F.row_number().over(w).cast("bigint").alias("rn"), F.rank().over(w).cast("bigint").alias("rk"), F.dense_rank().over(w).cast("bigint").alias("dr"), F.ntile(4).over(w).cast("bigint").alias("nt"), F.percent_rank().over(w).alias("pr"))


def embedding_signs(s, d):
    e = t(s, d, "embeddings").where("embedding is not null and label is not null")
    best = F.array_position("embedding", F.array_max("embedding"))
    return e.groupBy("label").agg(F.sort_array(F.collect_list(F.struct("vec_id", best.alias("p")))).alias("r")).select("label", F.array_join(F.col("r.p").cast("array<string>"), ">").alias("dims"))


def windows(s, d):
    e = t(s, d, "events")
    day = e.groupBy("user_id", F.window("ts", "1 day").alias("w")).agg(F.count("*").alias("n"))
    return day.select("user_id", F.unix_micros("w.start").alias("start_us"), "n")


def sessions(s, d):
    e = t(s, d, "events")
    one = e.groupBy("user_id", F.session_window("ts", "6 hours").alias("w")).agg(F.count("*").alias("n"))
    return one.groupBy("user_id").agg(F.count("*").alias("sessions"), F.max("n").alias("longest"))


def with_views(s, d, sql):
    for name in ("orders", "customer", "events"):
        S.table(s, d, name).createOrReplaceTempView(name)
    return s.sql(sql)


CORRELATED = "SELECT o_orderkey FROM orders o WHERE o_totalprice > (SELECT avg(o_totalprice) FROM orders i WHERE i.o_custkey = o.o_custkey)"
CTE = "WITH n AS (SELECT o_custkey, count(*) AS n FROM orders GROUP BY o_custkey) SELECT n, count(*) AS customers FROM n GROUP BY n"
EXISTS = "SELECT c_custkey FROM customer WHERE EXISTS (SELECT 1 FROM orders WHERE o_custkey = c_custkey AND o_orderpriority = '5-LOW')"
SCALAR = "SELECT event_type, count(*) AS n FROM events WHERE value > (SELECT avg(value) FROM events) GROUP BY event_type"


def with_udfs(s, d, name, sql):
    udfs.register(s)
    S.DATABASES[name](s, d).createOrReplaceTempView("seqs")
    return s.sql(sql)


def dictionary(s, d):
    n = t(s, d, "events").groupBy(F.col("event_type").alias("symbol")).agg(F.count("*").alias("n"))
    return n.select("symbol", "n", F.row_number().over(W.orderBy(F.col("n").desc(), "symbol")).cast("bigint").alias("sym_id"))


def json_symbols(s, d):
    k = F.from_json("props", "k int")["k"]
    return t(s, d, "events").groupBy(F.floor(k / 10).cast("bigint").alias("bucket")).agg(F.count("*").alias("n"))


def arrays(s, d):
    db = S.seq_order5(s, d)
    x = F.col("symbols")
    return db.select("seq_id", F.size(x).cast("bigint").alias("n"), F.size(F.array_distinct(x)).cast("bigint").alias("different"), F.array_join(F.array_sort(F.array_distinct(x)), ",").alias("sorted"), F.element_at(x, -1).alias("last_symbol"), F.array_contains(x, "5-LOW").alias("low"))


def strings(s, d):
    o = t(s, d, "orders")
    p = F.col("o_orderpriority")
    return o.select("o_orderkey", F.upper(p).alias("up"), F.length(p).cast("bigint").alias("len"), F.substring(p, 1, 1).alias("first_char"), F.regexp_replace(p, "[0-9]-", "").alias("word"), F.split_part(p, F.lit("-"), F.lit(2)).alias("tail"), F.concat(F.lpad(F.col("o_custkey").cast("string"), 8, "0"), F.lit("|"), p).alias("key"))


def dates(s, d):
    x = F.col("o_orderdate")
    return t(s, d, "orders").select("o_orderkey", F.year(x).cast("bigint").alias("y"), F.month(x).cast("bigint").alias("m"), F.date_format(x, "yyyy-MM-dd").alias("day"), F.unix_micros(F.date_trunc("month", x)).alias("month_us"), F.datediff(x, F.lit("1992-01-01").cast("date")).cast("bigint").alias("days"))


def intervals(s, d):
    w = W.partitionBy("o_custkey").orderBy("o_orderdate", "o_orderkey")
    o = t(s, d, "orders").select("o_custkey", (F.unix_micros("o_orderdate") - F.unix_micros(F.lag("o_orderdate").over(w))).alias("gap"))
    return o.where("gap is not null").groupBy("o_custkey").agg(F.min("gap").alias("min_gap"), F.max("gap").alias("max_gap"))


def maths(s, d):
    x = F.col("o_totalprice")
    return t(s, d, "orders").select("o_orderkey", F.floor(x).cast("bigint").alias("fl"), F.ceil(x).cast("bigint").alias("ce"), F.abs(-x).alias("ab"), F.pmod(F.col("o_orderkey"), F.lit(7)).cast("bigint").alias("md"), F.sqrt(x).alias("sq"), F.greatest(x, F.lit(1000.0)).alias("gr"))


def maps(s, d):
    n = t(s, d, "events").groupBy("user_id", "event_type").agg(F.count("*").alias("n"))
    m = n.groupBy("user_id").agg(F.map_from_entries(F.collect_list(F.struct("event_type", "n"))).alias("m"))
    return m.select("user_id", F.coalesce(F.try_element_at("m", F.lit("click")), F.lit(0)).alias("clicks"), F.size(F.map_keys("m")).cast("bigint").alias("kinds"), F.aggregate(F.map_values("m"), F.lit(0).cast("bigint"), lambda a, b: a + b).alias("total"))


def jsons(s, d):
    k = F.get_json_object("props", "$.k").cast("bigint")
    return t(s, d, "events").select("event_id", k.alias("k"), F.to_json(F.struct(F.col("event_id").alias("id"))).alias("js"))


QUERIES = {
    "src_parquet_scan": scan_all,
    "src_csv_json_roundtrip": roundtrip,
    "src_partitioned_sink": partitioned,
    "src_bucketed_sequences": bucketed,
    "src_symbol_lines": symbol_lines,
    "src_symbol_source": symbol_source,
    "seq_positions": lambda s, d: S.positions(t(s, d, "orders"), "o_custkey", ["o_orderdate", "o_orderkey"], "o_orderpriority").select("seq_id", F.col("pos").cast("bigint").alias("pos"), "symbol"),
    "seq_packed": lambda s, d: S.seq_user5(s, d).select("seq_id", F.array_join("symbols", ">").alias("symbols")),
    "seq_stats": seq_stats,
    "seq_dictionary": dictionary,
    "seq_from_json": json_symbols,
    "seq_tags": lambda s, d: S.seq_tag18(s, d).select("seq_id", F.array_join("symbols", ">").alias("tags")),
    "seq_tokens": lambda s, d: t(s, d, "documents").select("lang", F.explode(F.regexp_extract_all(F.lower("text"), F.lit("[a-z]+"), 0)).alias("w")).groupBy("lang", "w").agg(F.count("*").alias("n")).where("n >= 50"),
    "seq_embedding_signs": embedding_signs,
    "seq_by_window": windows,
    "seq_by_sliding": sliding,
    "seq_by_session": sessions,
    "rel_filter_project": lambda s, d: t(s, d, "lineitem").where(F.col("l_quantity").between(10, 20) & F.col("l_returnflag").isin("A", "R") & F.col("l_linestatus").like("F%") & ~F.col("l_discount").eqNullSafe(None)).select("l_orderkey", "l_linenumber", (F.col("l_extendedprice") * (1 - F.col("l_discount"))).alias("revenue")),
    "join_hash_lineage": lineage,
    "join_broadcast_lineage": lambda s, d: lineage_by(s, d, "broadcast"),
    "join_shuffle_hash_lineage": lambda s, d: lineage_by(s, d, "shuffle_hash"),
    "join_merge_lineage": lambda s, d: lineage_by(s, d, "merge"),
    "join_semi": lambda s, d: supporters(s, d, "left_semi"),
    "join_anti": lambda s, d: supporters(s, d, "left_anti"),
    "join_asof_next": asof_next,
    "join_range_interval": interval_pairs,
    "join_outer_full": outer_zero,
    "join_cross_candidates": candidates,
    "agg_group": lambda s, d: by_segment(s, d).groupBy("c_mktsegment").agg(F.count("*").alias("n")),
    "agg_distinct": lambda s, d: by_segment(s, d).groupBy("c_mktsegment").agg(F.countDistinct("o_custkey").alias("n")),
    "agg_rollup": lambda s, d: named_levels(by_segment(s, d).rollup("c_mktsegment", "o_orderpriority").agg(F.count("*").alias("n"))),
    "agg_cube": lambda s, d: named_levels(by_segment(s, d).cube("c_mktsegment", "o_orderpriority").agg(F.count("*").alias("n"))),
    "agg_grouping_sets": lambda s, d: named_levels(by_segment(s, d).groupingSets([["c_mktsegment"], ["o_orderpriority"]], "c_mktsegment", "o_orderpriority").agg(F.count("*").alias("n"))),
    "agg_filter_pivot": lambda s, d: t(s, d, "events").groupBy("user_id").pivot("event_type", ["click", "purchase"]).agg(F.count(F.lit(1))).na.fill(0),
    "agg_approx": approx,
    "agg_collect_max_by": last_and_mode,
    "win_ranking": ranking,
    "win_lag_lead_transitions": transitions,
    "win_frames": frames,
    "win_gaps": gaps,
    "topk_per_group": lambda s, d: ranking(s, d).where("rn <= 2").select("o_orderkey", "rn"),
    "sort_limit_offset": lambda s, d: t(s, d, "customer").orderBy(F.col("c_acctbal").desc(), "c_custkey").offset(5).limit(10).select("c_custkey", "c_acctbal"),
    "fn_string": strings,
    "fn_date": dates,
    "fn_math": maths,
    "fn_array": arrays,
    "fn_map": maps,
    "fn_json": jsons,
    "fn_interval": intervals,
    "sql_correlated": lambda s, d: with_views(s, d, CORRELATED),
    "sql_cte": lambda s, d: with_views(s, d, CTE),
    "sql_exists": lambda s, d: with_views(s, d, EXISTS),
    "sql_scalar": lambda s, d: with_views(s, d, SCALAR),
    "fn_support_native": lambda s, d: S.seq_user5(s, d).select("seq_id", support_native(F.col("symbols"), "click>purchase").alias("n")),
    "sql_udtf_mine": lambda s, d: with_udfs(s, d, "role3", "SELECT g.pattern, sum(g.n) AS n FROM seqs, LATERAL grow_pattern(symbols, 'user') g GROUP BY g.pattern"),
    "udf_scalar": lambda s, d: with_udfs(s, d, "user5", "SELECT seq_id, rep_support(symbols, 'click>purchase') AS n FROM seqs"),
    "udf_arrow": lambda s, d: with_udfs(s, d, "user5", "SELECT seq_id, rep_support_arrow(symbols, 'click>purchase') AS n FROM seqs"),
    "udaf": lambda s, d: with_udfs(s, d, "user5", "SELECT seq_id % 7 AS grp, rep_support_sum(symbols, 'click>purchase') AS n FROM seqs GROUP BY seq_id % 7"),
}

CLICKS = O.counters("user5", ["click>purchase"])
SEG = "orders JOIN customer ON o_custkey = c_custkey"
LEVELS = "coalesce(c_mktsegment, '*') AS segment, coalesce(o_orderpriority, '*') AS priority, count(*) AS n"
ORACLES = {
    "src_parquet_scan": " UNION ALL ".join(f"SELECT '{x}' AS name, count(*) AS n FROM {x}" for x in TABLES),
    "src_csv_json_roundtrip": " UNION ALL ".join(f"SELECT '{x}' AS name, f AS format, count(*) AS n, sum({x[0]}_{x}key)::BIGINT AS keys FROM {x}, (SELECT unnest(['csv', 'json', 'orc']) AS f) GROUP BY f" for x in ("region", "nation")),
    "src_partitioned_sink": f"WITH RECURSIVE {O.levels('role3', 20, 50)} SELECT {O.OUT} FROM freq WHERE len = 2",
    "src_bucketed_sequences": f"SELECT seq_id, count(*) AS n, min_by(sym, pos) AS first_symbol FROM ({O.DB['user5']}) GROUP BY seq_id",
    "src_symbol_lines": f"SELECT value, count(*) AS n FROM (SELECT string_agg(sym, ' ' ORDER BY pos) AS value FROM ({O.DB['role3']}) GROUP BY seq_id) GROUP BY value",
    "seq_positions": f"SELECT seq_id, pos, sym AS symbol FROM ({O.DB['order5']})",
    "seq_packed": f"SELECT seq_id, string_agg(sym, '>' ORDER BY pos) AS symbols FROM ({O.DB['user5']}) GROUP BY seq_id",
    "seq_stats": " UNION ALL ".join(f"SELECT '{x}' AS db, count(DISTINCT seq_id) AS n_seqs, count(*) AS events, max(pos) AS longest, count(DISTINCT sym) AS symbols FROM ({O.DB[x]})" for x in ("user5", "order5", "role3")),
    "seq_dictionary": "SELECT symbol, n, row_number() OVER (ORDER BY n DESC, symbol) AS sym_id FROM (SELECT event_type AS symbol, count(*) AS n FROM events GROUP BY 1)",
    "seq_from_json": "SELECT floor((props->>'k')::INT / 10)::BIGINT AS bucket, count(*) AS n FROM events GROUP BY 1",
    "seq_tags": f"SELECT seq_id, string_agg(sym, '>' ORDER BY pos) AS tags FROM ({O.DB['tag18']}) GROUP BY seq_id",
    "seq_tokens": "SELECT lang, w, count(*) AS n FROM (SELECT lang, unnest(regexp_extract_all(lower(text), '[a-z]+')) AS w FROM documents) GROUP BY lang, w HAVING count(*) >= 50",
    "seq_embedding_signs": "SELECT label, string_agg(list_position(embedding, list_max(embedding))::VARCHAR, '>' ORDER BY vec_id) AS dims FROM embeddings WHERE embedding IS NOT NULL AND label IS NOT NULL GROUP BY label",
    "seq_by_window": "SELECT user_id, epoch_us(date_trunc('day', ts)) AS start_us, count(*) AS n FROM events GROUP BY 1, 2",
    "seq_by_session": """SELECT user_id, max(k) AS sessions, max(n) AS longest FROM (SELECT user_id, k, count(*) AS n FROM (
        SELECT user_id, (sum(new) OVER (PARTITION BY user_id ORDER BY ts, event_id))::BIGINT AS k FROM (SELECT *, CASE WHEN ts - lag(ts) OVER (PARTITION BY user_id ORDER BY ts, event_id) < INTERVAL 6 HOURS THEN 0 ELSE 1 END AS new FROM events)) GROUP BY 1, 2) GROUP BY 1""",
    "rel_filter_project": "SELECT l_orderkey, l_linenumber, l_extendedprice * (1 - l_discount) AS revenue FROM lineitem WHERE l_quantity BETWEEN 10 AND 20 AND l_returnflag IN ('A', 'R') AND l_linestatus LIKE 'F%' AND l_discount IS NOT NULL",
    "join_hash_lineage": "SELECT p_brand, count(*) AS n, count(DISTINCT o_custkey) AS customers FROM lineitem JOIN orders ON l_orderkey = o_orderkey JOIN part ON l_partkey = p_partkey GROUP BY 1",
    "join_semi": "SELECT c_custkey FROM customer WHERE c_custkey IN (SELECT o_custkey FROM orders WHERE o_orderpriority = '1-URGENT' GROUP BY 1 HAVING count(*) >= 2)",
    "join_anti": "SELECT c_custkey FROM customer WHERE c_custkey NOT IN (SELECT o_custkey FROM orders WHERE o_orderpriority = '1-URGENT' GROUP BY 1 HAVING count(*) >= 2)",
    "join_asof_next": "SELECT a.event_id, arg_min(b.event_id, (b.ts, b.event_id)) AS next_purchase FROM events a LEFT JOIN events b ON b.user_id = a.user_id AND b.event_type = 'purchase' AND (b.ts, b.event_id) > (a.ts, a.event_id) WHERE a.event_type = 'click' GROUP BY 1",
    "join_range_interval": "SELECT a.user_id, a.event_id AS click, b.event_id AS purchase FROM events a JOIN events b ON a.user_id = b.user_id AND a.event_type = 'click' AND b.event_type = 'purchase' AND b.ts > a.ts AND b.ts <= a.ts + INTERVAL 1 HOUR",
    "join_outer_full": "SELECT coalesce(c_custkey, o_custkey) AS key, coalesce(n, 0) AS n FROM customer FULL JOIN (SELECT o_custkey, count(*) AS n FROM orders GROUP BY 1) ON c_custkey = o_custkey",
    "join_cross_candidates": "SELECT a || '>' || b AS pattern FROM (SELECT DISTINCT event_type AS a FROM events), (SELECT DISTINCT event_type AS b FROM events)",
    "agg_group": f"SELECT c_mktsegment, count(*) AS n FROM {SEG} GROUP BY 1",
    "agg_distinct": f"SELECT c_mktsegment, count(DISTINCT o_custkey) AS n FROM {SEG} GROUP BY 1",
    "agg_rollup": f"SELECT {LEVELS} FROM {SEG} GROUP BY ROLLUP (c_mktsegment, o_orderpriority)",
    "agg_cube": f"SELECT {LEVELS} FROM {SEG} GROUP BY CUBE (c_mktsegment, o_orderpriority)",
    "agg_grouping_sets": f"SELECT {LEVELS} FROM {SEG} GROUP BY GROUPING SETS ((c_mktsegment), (o_orderpriority))",
    "agg_filter_pivot": "SELECT user_id, count(*) FILTER (event_type = 'click') AS click, count(*) FILTER (event_type = 'purchase') AS purchase FROM events GROUP BY 1",
    "agg_collect_max_by": "SELECT l.user_id, last, most FROM (SELECT user_id, arg_max(event_type, (ts, event_id)) AS last FROM events GROUP BY 1) l JOIN (SELECT user_id, arg_max(event_type, (n, event_type)) AS most FROM (SELECT user_id, event_type, count(*) AS n FROM events GROUP BY 1, 2) GROUP BY 1) m USING (user_id)",
    "win_ranking": "SELECT o_orderkey, row_number() OVER w AS rn, rank() OVER w AS rk, dense_rank() OVER w AS dr, ntile(4) OVER w AS nt, percent_rank() OVER w AS pr FROM orders WINDOW w AS (PARTITION BY o_custkey ORDER BY o_totalprice DESC, o_orderkey)",
    "win_lag_lead_transitions": "SELECT event_type, nxt, count(*) AS n FROM (SELECT event_type, lead(event_type) OVER (PARTITION BY user_id ORDER BY ts, event_id) AS nxt FROM events) WHERE nxt IS NOT NULL GROUP BY 1, 2",
    "win_frames": "SELECT o_orderkey, max(o_orderkey) OVER (w ROWS UNBOUNDED PRECEDING) AS running_max, count(*) OVER (w ROWS 2 PRECEDING) AS last3 FROM orders WINDOW w AS (PARTITION BY o_custkey ORDER BY o_orderdate, o_orderkey)",
    "win_gaps": f"""WITH RECURSIVE {O.levels('user5', 1, 2)} SELECT i.last - f.pos AS gap, count(*) AS n FROM inst i JOIN occ f ON f.seq_id = i.seq_id AND f.sym = 'click' AND f.rk = i.k WHERE i.pattern = 'click>purchase' GROUP BY 1""",
    "topk_per_group": "SELECT o_orderkey, rn FROM (SELECT o_orderkey, row_number() OVER (PARTITION BY o_custkey ORDER BY o_totalprice DESC, o_orderkey) AS rn FROM orders) WHERE rn <= 2",
    "sort_limit_offset": "SELECT c_custkey, c_acctbal FROM customer ORDER BY c_acctbal DESC, c_custkey LIMIT 10 OFFSET 5",
    "fn_string": "SELECT o_orderkey, upper(o_orderpriority) AS up, length(o_orderpriority) AS len, substr(o_orderpriority, 1, 1) AS first_char, regexp_replace(o_orderpriority, '[0-9]-', '', 'g') AS word, split_part(o_orderpriority, '-', 2) AS tail, lpad(o_custkey::VARCHAR, 8, '0') || '|' || o_orderpriority AS key FROM orders",
    "fn_date": "SELECT o_orderkey, year(o_orderdate) AS y, month(o_orderdate) AS m, strftime(o_orderdate, '%Y-%m-%d') AS day, epoch_us(date_trunc('month', o_orderdate)::TIMESTAMP) AS month_us, date_diff('day', DATE '1992-01-01', o_orderdate::DATE) AS days FROM orders",
    "fn_math": "SELECT o_orderkey, floor(o_totalprice)::BIGINT AS fl, ceil(o_totalprice)::BIGINT AS ce, abs(-o_totalprice) AS ab, o_orderkey % 7 AS md, sqrt(o_totalprice) AS sq, greatest(o_totalprice, 1000.0::DOUBLE) AS gr FROM orders",
    "fn_array": f"SELECT seq_id, count(*) AS n, count(DISTINCT sym) AS different, string_agg(DISTINCT sym, ',' ORDER BY sym) AS sorted, max_by(sym, pos) AS last_symbol, bool_or(sym = '5-LOW') AS low FROM ({O.DB['order5']}) GROUP BY seq_id",
    "fn_map": "SELECT user_id, count(*) FILTER (event_type = 'click') AS clicks, count(DISTINCT event_type) AS kinds, count(*) AS total FROM events GROUP BY 1",
    "fn_json": "SELECT event_id, (props->>'k')::BIGINT AS k, '{\"id\":' || event_id || '}' AS js FROM events",
    "fn_interval": "SELECT o_custkey, min(gap) AS min_gap, max(gap) AS max_gap FROM (SELECT o_custkey, epoch_us(o_orderdate) - epoch_us(lag(o_orderdate) OVER (PARTITION BY o_custkey ORDER BY o_orderdate, o_orderkey)) AS gap FROM orders) WHERE gap IS NOT NULL GROUP BY 1",
    "sql_correlated": CORRELATED,
    "sql_cte": CTE,
    "sql_exists": EXISTS,
    "sql_scalar": SCALAR,
    "sql_udtf_mine": f"WITH RECURSIVE {O.levels('role3', 1, 2)} SELECT pattern, count(*) AS n FROM inst WHERE pattern LIKE 'user>%' GROUP BY 1",
    "udf_scalar": f"WITH RECURSIVE {CLICKS} SELECT seq_id, n FROM per_seq",
    "udf_arrow": f"WITH RECURSIVE {CLICKS} SELECT seq_id, n FROM per_seq",
    "udaf": f"WITH RECURSIVE {CLICKS} SELECT seq_id % 7 AS grp, sum(n)::BIGINT AS n FROM per_seq GROUP BY 1",
}
for _name in ("broadcast", "shuffle_hash", "merge"):
    ORACLES[f"join_{_name}_lineage"] = ORACLES["join_hash_lineage"]
ORACLES["fn_support_native"] = ORACLES["udf_scalar"]
ORACLES["seq_by_sliding"] = "SELECT user_id, epoch_us(date_trunc('day', ts)) - k * 86400000000 AS start_us, count(*) AS n FROM events, (SELECT unnest([0, 1]) AS k) GROUP BY 1, 2"
ORACLES["src_symbol_source"] = f"SELECT symbols, count(*) AS n FROM (SELECT string_agg(sym, '>' ORDER BY pos) AS symbols FROM ({O.DB['role3']}) GROUP BY seq_id) GROUP BY symbols"
