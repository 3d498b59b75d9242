"""Training-data operators against SQL, brute force, round trips and held-out accuracy."""

import hashlib
import math
import re
import zlib
from collections import Counter

import numpy as np
from repseq import _tokenizer_assets
import pyarrow as pa
import pytest
import xxhash
from conftest import answer, ordered
from pyspark.sql import functions as F

from repseq.llm import attention, audio, chat, common, embeddings, lm, mixing, packing, registry, sharding, simhash, substring, tokens, toxicity

D = "/root/testdata/sf0.001"
WORD = re.compile(rb"[^\x20\x09-\x0D]+")
ODD = [
    (1, "one two three"), (2, ""), (3, None), (None, "no id here"), (5, " ".join(["again"] * 400)), (5, "repeated id"),
    (7, "\t \n"), (8, "x" * 5000), (9, "Ünïcode  ÀB\x0bc"), (10, " ".join(["again"] * 400)), (None, None),
]


def docs(spark, rows, extra="size bigint, score string, fp int, _block int"):
    data = [(i, t, None, 1, "s", 2, 3) for i, t in rows]
    return spark.createDataFrame(data, f"doc_id bigint, text string, source string, {extra}")


@pytest.mark.parametrize("name", sorted(registry.oracle_sql()))
def test_against_sql(spark, name):
    df = registry.queries()[name](spark, D)
    names, want = answer(registry.oracle_sql()[name], D)
    assert sorted(df.columns) == names and ordered(df.select(*names).collect()) == want


@pytest.mark.parametrize("rows", [ODD, []])
def test_odd_rows(spark, rows):
    df = docs(spark, rows)
    n = len(rows)
    assert simhash.near_duplicates(df).count() == n
    assert substring.dedup_substrings(df).count() == n
    assert mixing.mix(df).count() == n
    assert len({(r.doc_id, r.doc_tokens, r.sequence_id, r.offset) for r in packing.pack(df).collect()}) >= n
    assert lm.scored(df, F.lit(True)).count() == n
    labels = spark.createDataFrame([(1, 0), (5, 1), (9, None)], "doc_id bigint, toxic int")
    assert toxicity.rejected(df, labels).where("score between 0 and 1").count() == n
    prints = audio.fingerprints(df.withColumn("audio", F.encode("text", "UTF-8")), "doc_id", "audio", 8, 8000, 512, 64)
    assert audio.search(prints, "doc_id", F.lit(True)).count() == n
    assert sharding.place(df, sharding.lookup_table(spark, sharding.named_shards(spark, 3), 101), "doc_id", 101).where("shard is not null").count() == n


def test_simhash_components(spark):
    rows = simhash.op2_simhash(spark, D).collect()
    fp = np.array([int(r.fingerprint, 16) for r in rows], np.uint64)
    forest = common.Forest(len(rows))
    i, j = np.nonzero(np.bitwise_count(fp[:, None] ^ fp[None, :]) <= 3)
    forest.union(i, j)
    ids = np.array([r.doc_id for r in rows])
    root = forest.roots(np.arange(len(rows)))
    low = {r: ids[root == r].min() for r in set(root.tolist())}
    assert all(r.component_id == low[k] for r, k in zip(rows, root.tolist()))


def test_simhash_bits():
    words = b"the cat sat on THE mat the cat sat".lower().split()
    import xxhash

    h = [xxhash.xxh64_intdigest(b" ".join(words[k : k + 3]), 42) for k in range(len(words) - 2)]
    want = sum(1 << b for b in range(64) if 2 * sum(x >> b & 1 for x in h) > len(h))
    assert simhash.bits_of(b"the cat sat on THE mat  the\tcat sat", 3) == want and simhash.bits_of(b" ", 3) == 0


def test_vantage_point_search_is_exact(spark):
    rng = np.random.default_rng(1)
    base = rng.integers(0, 2**63, 400, dtype=np.uint64)
    flip = base ^ (np.uint64(1) << rng.integers(0, 64, 400).astype(np.uint64)) ^ (np.uint64(1) << rng.integers(0, 64, 400).astype(np.uint64))
    fp = np.unique(np.concatenate([base, flip]))
    df = spark.createDataFrame([(int(x), k) for k, x in enumerate(fp.view(np.int64))], "fp bigint, rep bigint")
    got = common.Forest(len(fp))
    edges = simhash.links(df, 3, 256, 16).collect()
    got.union(np.array([r.u for r in edges]), np.array([r.v for r in edges]))
    want = common.Forest(len(fp))
    want.union(*np.nonzero(np.bitwise_count(fp[:, None] ^ fp[None, :]) <= 3))
    every = np.arange(len(fp))
    assert (got.roots(every) == want.roots(every)).all()


def test_embeddings_against_brute_force(spark):
    rng = np.random.default_rng(2)
    rows, k = [], 0
    for group in (1, 1, 2, 5, 120):
        center = rng.standard_normal(16)
        for _ in range(group):
            rows.append((k, (center + 0.05 * rng.standard_normal(16)).tolist(), 1))
            k += 1
    rows += [(k, rows[0][1], 1), (k + 1, rows[0][1], 2), (k + 2, None, 1), (k + 3, [0.0] * 16, 1), (k + 4, [float("nan")] + [1.0] * 15, 1),
             (k + 5, [None] + [1.0] * 15, 1), (k + 6, rows[0][1], None), (k + 7, [1.0, 2.0], 1)]
    df = spark.createDataFrame(rows, "vec_id bigint, embedding array<double>, label int")
    got = {r.vec_id: r for r in embeddings.near_duplicates(df).collect()}
    assert len(got) == len(rows)
    links = []
    for i, v, l in rows:
        near = []
        for j, w, m in rows:
            ok = all(x is not None and all(y is not None and math.isfinite(y) for y in x) and any(x) for x in (v, w)) and l == m is not None and len(v) == len(w)
            if ok and i != j and np.dot(v, w) / np.linalg.norm(v) / np.linalg.norm(w) >= 0.93:
                near.append(j)
        assert got[i].n_links == len(near)
        links += [(i, j) for j in near]
    root = {i: i for i, _, _ in rows}
    for _ in rows:
        for i, j in links:
            root[i] = root[j] = min(root[i], root[j])
    assert {i: r.component_id for i, r in got.items()} == root
    assert all(r.kept == (i == r.component_id) for i, r in got.items())


def cosine_truth(x, label):
    """Links and components by brute force."""
    u = x / np.linalg.norm(x, axis=1, keepdims=True)
    near = (u @ u.T >= 0.93) & (label[:, None] == label[None, :]) & ~np.eye(len(x), dtype=bool)
    forest = common.Forest(len(x))
    forest.union(*np.nonzero(near))
    return near.sum(axis=1), forest.roots(np.arange(len(x)))


@pytest.mark.parametrize("parts", [1, 8, 211])
def test_embeddings_whatever_the_partitions(spark, parts):
    """Clusters over several tiles, pairs at the threshold, three vectors alone in a label: as many
    links and the same components as brute force, for few and for many partitions."""
    rng = np.random.default_rng(11)
    hub = rng.standard_normal(32)
    pairs = rng.standard_normal((300, 32))
    x = np.concatenate([
        hub + 0.02 * rng.standard_normal((1300, 32)), rng.standard_normal((500, 32)),
        pairs, pairs + 0.3 * rng.standard_normal((300, 32)), rng.standard_normal(32) + 0.01 * rng.standard_normal((3, 32)),
    ])
    label = np.array([1] * (len(x) - 3) + [2] * 3)
    n, root = cosine_truth(x, label)
    df = spark.createDataFrame([(k, v.tolist(), int(y)) for k, (v, y) in enumerate(zip(x, label))], "vec_id bigint, embedding array<double>, label int")
    before = spark.conf.get("spark.sql.shuffle.partitions")
    spark.conf.set("spark.sql.shuffle.partitions", parts)
    try:
        got = sorted((r.vec_id, r.n_links, r.component_id) for r in embeddings.near_duplicates(df).collect())
    finally:
        spark.conf.set("spark.sql.shuffle.partitions", before)
    assert n[-3:].tolist() == [2, 2, 2]
    assert got == list(zip(range(len(x)), n.tolist(), root.tolist()))


def test_passes_grow_with_the_largest_label():
    assert embeddings.passes_for(100, 128, 0.93) == 1
    few, more = (embeddings.passes_for(n, 128, 0.93) for n in (10_000, 10_000_000))
    assert 1 < few < more


def test_embeddings_odd_tables(spark):
    kind = "vec_id bigint, embedding array<double>, label int, rep int, place int, n int"
    assert embeddings.near_duplicates(spark.createDataFrame([], kind)).count() == 0
    rows = [(1, [1.0, 0.0], 3, 1, 1, 1), (1, [1.0, 0.0], 3, 1, 1, 1), (None, [1.0, 0.0], 3, 1, 1, 1), (2, [], 3, 1, 1, 1), (4, [2.0, 0.001], 3, 1, 1, 1)]
    got = sorted(((r.vec_id or -1, r.n_links, r.component_id) for r in embeddings.near_duplicates(spark.createDataFrame(rows, kind)).collect()), key=str)
    assert got == sorted([(1, 2, 1), (1, 2, 1), (4, 2, 1), (2, 0, 2), (-1, 2, 1)], key=str)


def test_lookup_table_turns(spark):
    slots, n = 101, 7
    rows = {r.slot: r.shard for r in sharding.lookup_table(spark, sharding.named_shards(spark, n), slots).collect()}
    h = lambda s: int(hashlib.md5(s.encode()).hexdigest()[:15], 16)
    owner, nxt, turn = {}, [0] * n, 0
    names = [f"shard-{k:03d}" for k in range(n)]
    while len(owner) < slots:
        i = turn % n
        while True:
            c = (h("offset:" + names[i]) % slots + nxt[i] * (h("skip:" + names[i]) % (slots - 1) + 1)) % slots
            nxt[i] += 1
            if c not in owner:
                owner[c] = names[i]
                break
        turn += 1
    assert rows == owner


def test_toxicity_finds_planted_words(spark):
    rng = np.random.default_rng(3)
    vocab = [f"w{k}" for k in range(300)]
    rows, labels = [], []
    for i in range(400):
        words = [vocab[k] for k in rng.integers(0, 300, 60)]
        if i % 4 == 0:
            for k in rng.integers(0, 60, 4):
                words[k] = f"slurf{'abcdefgh'[rng.integers(0, 8)]}"
        rows.append((i, " ".join(words)))
        labels.append((i, int(i % 4 == 0)))
    df = spark.createDataFrame(rows, "doc_id bigint, text string")
    lab = spark.createDataFrame(labels, "doc_id bigint, toxic int")
    got = {r.doc_id: r.predicted for r in toxicity.rejected(df, lab).collect()}
    held = [i for i in range(400) if zlib.crc32(str(i).encode()) % 4 == 2]
    assert np.mean([got[i] == int(i % 4 == 0) for i in held]) > 0.95


def test_kneser_ney_against_a_plain_count():
    """Log-likelihood ratios of words against the definition, with dictionaries of n-grams."""
    words, n = [b"abc", b"abd", b"b", b"cab", b"abcabcab"], np.array([[3.0, 0], [1, 4], [2, 2], [0, 1], [1, 1]])
    m = toxicity.Model(words, n)
    order, top, lower = toxicity.ORDER, [Counter(), Counter()], {}
    for w, row in zip(words, n):
        s = toxicity.START + w + toxicity.STOP
        for i in range(1, len(s)):
            for k in (0, 1):
                top[k][s[max(0, i - order + 1) : i + 1]] += row[k]
    grams = set(top[0]) | set(top[1])
    above = {g for g in grams if len(g) == order}
    for k in range(order - 1, 0, -1):
        lower[k] = Counter(g[1:] for g in above)
        above = set(lower[k]) | {g for g in grams if len(g) == k}
    disc = lambda c: (lambda a, b: a / (a + 2 * b) if a else 0.5)(sum(v == 1 for v in c), sum(v == 2 for v in c))

    def shared(g):
        if not g:
            return 1 / 256
        c = lower[len(g)]
        d, total, kinds = disc(c.values()), sum(v for x, v in c.items() if x[:-1] == g[:-1]), sum(x[:-1] == g[:-1] for x in c)
        return (max(c[g] - d, 0) + d * kinds * shared(g[1:])) / total if total else shared(g[1:])

    def p(k, g):
        c = {x: v for x, v in top[k].items() if v}
        d, total = disc([top[k][x] for x in grams]), sum(v for x, v in c.items() if x[:-1] == g[:-1])
        kinds = sum(x[:-1] == g[:-1] for x in c)
        return (max(top[k][g] - d, 0) + d * kinds * shared(g[1:])) / total if total else shared(g[1:])

    for w in [*words, b"abx", b"zzz", b"cabd"]:
        s = toxicity.START + w + toxicity.STOP
        want = sum(math.log(p(1, g) / p(0, g)) for g in (s[max(0, i - order + 1) : i + 1] for i in range(1, len(s))) if g in grams or any(x[:-1] == g[:-1] for x in grams))
        assert abs(m.of_words([w])[0][0] - want) < 1e-9


def test_toxicity_features_of_windows():
    words = [f"w{k}".encode() for k in range(200)]
    m = toxicity.Model(words, np.ones((200, 2)))
    seen = toxicity.Seen(m)
    seen.places(words)
    seen.d = np.where(np.arange(200) % 50 < 2, 5.0, 0.1)
    text = b" ".join(words)
    f = m.features([text, None, b"", b" ".join(words[:3])], seen)
    more = np.maximum(seen.d - toxicity.CHANCE, 0)
    best = max(more[k : k + toxicity.SPAN].sum() for k in range(200 - toxicity.SPAN + 1)) / toxicity.SPAN
    np.testing.assert_allclose(f[0, :4], [seen.d.sum() / seen.size.sum(), more.sum() / 200, more.sum() / np.sqrt(200), best])
    assert not f[1:3].any() and np.isclose(f[3, 3], more[:3].sum() / toxicity.SPAN)


def test_substring_levels(spark):
    assert substring.lengths(13) == [7, 13]
    same = "a b c d e f g h i j k l m n"
    df = spark.createDataFrame([(2, "x " + same), (1, same + " y"), (3, "a b c d e f g")], "doc_id bigint, text string")
    got = {r.doc_id: (r.kept_text, r.n_removed, [tuple(s) for s in r.removed_spans]) for r in substring.dedup_substrings(df).collect()}
    assert got == {1: (same + " y", 0, []), 2: ("x", 14, [(1, 14)]), 3: ("a b c d e f g", 0, [])}


def test_substring_longer_windows_and_early_end(spark):
    """Several doublings, against brute force; and a table where no candidate survives."""
    assert substring.lengths(50) == [7, 13, 25, 50]
    rng = np.random.default_rng(13)
    long = [f"w{x}" for x in rng.integers(0, 500, 120)]
    rows = [(k, " ".join([f"a{k}", *long[k : k + 40 + 10 * (k % 7)], f"b{k}"])) for k in range(12)]
    df = spark.createDataFrame(rows, "doc_id bigint, text string")
    first = {}
    for k, t in rows:
        w = t.split()
        for i in range(len(w) - 49):
            first.setdefault(tuple(w[i : i + 50]), k)
    want = {}
    for k, t in rows:
        w = t.split()
        gone = {i + j for i in range(len(w) - 49) if first[tuple(w[i : i + 50])] < k for j in range(50)}
        want[k] = " ".join(x for i, x in enumerate(w) if i not in gone)
    got = {r.doc_id: r.kept_text for r in substring.dedup_substrings(df, window=50).collect()}
    assert got == want and any(len(want[k]) < len(t) for k, t in rows)
    alone = spark.createDataFrame([(k, " ".join(f"{k}x{j}" for j in range(60))) for k in range(5)], "doc_id bigint, text string")
    assert substring.dedup_substrings(alone).agg(F.sum("n_removed")).first()[0] == 0


def test_chat_round_trip_of_forks(spark):
    nasty = "\\<s>[INST]\\[/INST]</s>\\\\</s"
    posts = [("t", 1, None, "user", nasty, 1.0), ("t", 2, 1, "assistant", nasty, 5.0), ("t", 3, 1, "assistant", "other", 1.0),
             ("t", 4, 2, "user", None, 0.0), ("u", 1, 9, "user", "root with a lost parent", None), ("c", 1, 2, "user", "cycle", 1.0), ("c", 2, 1, "user", "cycle", 1.0)]
    df = spark.createDataFrame(posts, "tree string, node bigint, parent bigint, role string, text string, score double")
    best = chat.format_trees(df).withColumn("turns", chat.read_back(F.col("formatted"))).collect()
    got = {r.tree: [tuple(t) for t in r.turns] for r in best}
    assert got == {"t": [("user", nasty), ("assistant", nasty), ("user", "")], "u": [("user", "root with a lost parent")]}
    assert {(r.tree, r.leaf) for r in chat.format_trees(df, 2).collect()} == {("t", 4), ("t", 3), ("u", 1)}


def small_net(ids=6, seed=3, experts=3, size=4):
    rng = np.random.default_rng(seed)
    t = rng.random((ids, experts)) + 0.1
    return attention.Net(rng.standard_normal((ids, size)), rng.standard_normal((experts, size)), t / t.sum(axis=0), 0.5, 0.4, seed)


def by_hand(net, before, target, skip):
    """Natural log-probabilities of one window's targets, position by position."""
    p, out = {k: np.asarray(v, float) for k, v in net.p.items()}, []
    x = net.E[before].astype(float) + p["P"][: len(before)]
    for i in range(skip, len(before)):
        s = np.array([(x[i] @ p["Q"]) @ (x[j] @ p["K"]) for j in range(i + 1)])
        a = np.exp(s - s.max())
        c = (a / a.sum()) @ x[: i + 1]
        z = x[i] @ p["W0"] + p["A"][i] * c @ p["W1"] + p["b"]
        pi = np.exp(z - z.max())
        out.append(np.log(pi / pi.sum() @ net.T[target[i]].astype(float)))
    return np.array(out)


def test_attention_against_a_plain_forward_pass():
    """Each id is scored once, from all ids up to it in the first window and half a span later on."""
    net, span, half = small_net(), attention.SPAN, attention.SPAN // 2
    ids = np.random.default_rng(1).integers(0, 6, 5 * span + 3)
    got = attention.score_sequences(net, ids, np.array([len(ids)]))
    first, skip, length = attention.windows(np.array([len(ids)]))
    assert sorted(x for f, s, n in zip(first, skip, length) for x in range(f + s, f + n)) == list(range(len(ids)))
    assert (skip[1:] >= half).all()
    before = np.concatenate([[net.begin], ids[:-1]])
    for f, s, n in zip(first, skip, length):
        want = by_hand(net, before[f : f + n], ids[f : f + n], s) / np.log(10)
        np.testing.assert_allclose(got[f + s : f + n], want, atol=1e-4)


def test_attention_gradient_and_shares():
    net = small_net()
    rng = np.random.default_rng(2)
    before, ids, sizes = rng.integers(0, 7, 9), rng.integers(0, 6, 9), np.array([5, 0, 4])
    net.p = {k: v + 0.1 * rng.standard_normal(v.shape) for k, v in net.p.items()}
    sums, met, shares = attention.lesson(net, ids, sizes, before)
    g = attention.shaped(sums[:-2], net.p)

    def loss():
        return -sum(by_hand(net, before[a:b], ids[a:b], 0).sum() for a, b in ((0, 5), (5, 9)))

    assert abs(loss() - sums[-2]) < 1e-4 and sums[-1] == 9
    for name, at in (("Q", (1, 2)), ("K", (0, 3)), ("P", (1, 1)), ("P", (4, 0)), ("A", (2,)), ("W0", (3, 1)), ("W1", (2, 0)), ("b", (1,))):
        old = net.p[name][at]
        net.p[name][at] = old + 1e-4
        up = loss()
        net.p[name][at] = old - 1e-4
        down = loss()
        net.p[name][at] = old
        assert abs((up - down) / 2e-4 - g[name][at]) < 2e-3, name
    assert met.tolist() == sorted(set(ids.tolist()))
    np.testing.assert_allclose(shares.sum(axis=1), np.bincount(ids)[met], rtol=1e-5)


def test_lm_counts_and_base(spark):
    rows = lm.op8_lm(spark, D).collect()
    text = {r.doc_id: r.text or "" for r in common.table(spark, D, "documents").collect()}
    tokens = {i: WORD.findall(t.encode().lower()) + [b"\n"] for i, t in text.items()}
    c = Counter(w for i, ws in tokens.items() if zlib.crc32(str(i).encode()) % 5 != 1 for w in ws)
    n, v = sum(c.values()), len(c)
    assert len(rows) == len(text)
    for r in rows:
        base = sum(math.log10((c[w] + 0.5) / (n + 0.5 * (v + 1))) for w in tokens[r.doc_id])
        assert (r.n_tokens, r.n_known, r.train_tokens) == (len(tokens[r.doc_id]), sum(c[w] > 0 for w in tokens[r.doc_id]), n)
        assert abs(r.base_score - base) < 1e-6 * max(1, abs(base)) and r.score < 0


def test_words_are_kept_with_the_encoder():
    path = _tokenizer_assets.path(lm.VOCABULARY)
    w = lm.words_of(path)
    assert isinstance(w, lm.Words) and lm.words_of(path) is w
    flat, size = w.spelled(w.places([b"the", lm.END, b"anthem,", b"the"]))
    own = tokens.encoder(path)
    the, anthem = (np.frombuffer(own.whole(t), "<u2").tolist() for t in ("the", "anthem,"))
    assert flat.tolist() == [*the, own.size, *anthem, *the] and size.tolist() == [len(the), 1, len(anthem), len(the)]
    assert not own.parts and not own.known  # the table of words is the only memory
    common.drop_worker_caches()
    assert lm.words_of(path) is not w


def test_lm_scores_by_hand_and_whatever_the_partitions(spark, monkeypatch):
    """Scores from counts and the two nets, word by word; the same from any partitioning."""
    from pyspark import Broadcast

    vocab = ["the", "of", "anth", "reou", "haath", "ndthe", "blering", "tionre", "xq", "ouerly"]
    rng = np.random.default_rng(8)
    rows = [(k, " ".join(vocab[x] + ("zz" if rng.random() < 0.05 else "") for x in rng.integers(0, 10, 40)), k % 5 != 1) for k in range(60)]
    df = spark.createDataFrame(rows, "doc_id bigint, text string, train boolean")
    models = []
    teach = lm.Model.teach
    monkeypatch.setattr(lm.Model, "teach", lambda self, *a: (teach(self, *a), models.append(self))[0])
    a = {r.doc_id: r.score for r in lm.scored(df.repartition(1), F.col("train")).collect()}
    m = models[0]
    b = {r.doc_id: r.score for r in lm.scored(df.repartition(7, "text"), F.col("train")).collect()}
    assert all(abs(a[k] - b[k]) < 1e-3 for k in a)

    path = _tokenizer_assets.path(lm.VOCABULARY)
    words = lm.Words(path)
    tokens = {k: [w.encode() for w in t.split()] + [lm.END] for k, t, _ in rows}
    c = Counter(w for k, _, train in rows if train for w in tokens[k])
    for k in (0, 1, 6):
        place = words.places(tokens[k])
        lead = words.flat[words.start[place]].astype(np.int64)
        x = m.outer_ids.number[lead].astype(np.int64)
        before, total = np.concatenate([[m.outer.begin], x[:-1]]), 0.0
        for f, s, n in zip(*attention.windows(np.array([len(x)]))):
            total += by_hand(m.outer, before[f : f + n], x[f : f + n], s).sum() / np.log(10)
        for w, at, first in zip(tokens[k], place, lead):
            if c[w]:
                total += math.log10((1 - m.unseen[first]) * c[w] / m.counts[first])
                continue
            ids = words.flat[words.start[at] : words.start[at] + words.size[at]].astype(np.int64)
            target = m.inner_ids.number[np.append(ids[1:], m.stop)].astype(np.int64)
            total += math.log10(m.unseen[first]) + by_hand(m.inner, m.inner_in.number[ids].astype(np.int64), target, 0).sum() / np.log(10)
        assert abs(total - a[k]) < 1e-3 * abs(total)


def test_lm_learns_from_every_training_document(spark):
    df = spark.createDataFrame([(k, f"word{k % 7} and more", k % 5 != 1) for k in range(60)], "doc_id bigint, text string, train boolean")
    got, teach = [], lm.Model.teach
    lm.Model.teach = lambda self, lessons, singles: (got.extend(lm.unpack(bytes(r[0])) for r in lessons.select("data").collect()), teach(self, lessons, singles))[1]
    try:
        assert lm.scored(df, F.col("train")).where("score < 0").count() == 60
    finally:
        lm.Model.teach = teach
    assert sum(len(sizes) for _, sizes in got) == 48 and sum(len(lead) for lead, _ in got) == 48 * 4


def test_lm_beats_the_base_on_texts_of_two_languages(spark):
    rng = np.random.default_rng(9)
    kinds = [[f"{a}{b}" for a in "bdfg" for b in ("ing", "tion", "er", "ly")], [f"{a}{b}" for a in "pkqv" for b in ("heit", "chen", "ung", "lich")]]
    rows = [(k, " ".join(kinds[k % 2][x] for x in rng.integers(0, 16, 80))) for k in range(200)]
    df = spark.createDataFrame(rows, "doc_id bigint, text string")
    held = lm.scored(df, F.col("doc_id") % 5 != 1).where("not train").agg(F.sum("score"), F.sum("base_score"), F.sum("n_tokens")).first()
    assert (held[0] - held[1]) / held[2] > 0.2


def test_word_probabilities_sum_to_one(spark):
    """Over first ids, each expert; over known words of a first id and all that is left to new ones."""
    df = spark.createDataFrame([(k, "the cat sat on the mat and the hat") for k in range(8)], "doc_id bigint, text string")
    seen, teach = [], lm.Model.teach
    lm.Model.teach = lambda self, *a: (teach(self, *a), seen.append(self))[0]
    try:
        lm.scored(df, F.lit(True)).count()
    finally:
        lm.Model.teach = teach
    (m,) = seen
    absent = m.size - len(m.outer_ids.ids)
    np.testing.assert_allclose(m.outer.T[1:].sum(axis=0) + absent * m.outer.T[0], 1, rtol=1e-4)
    absent = m.size - len(m.inner_ids.ids)
    np.testing.assert_allclose(m.inner.T[1:].sum(axis=0) + absent * m.inner.T[0], 1, rtol=1e-4)
    assert ((m.unseen > 0) & (m.unseen <= 0.9)).all()


def test_subword_ids_are_those_of_the_tokenizer(monkeypatch):
    """Texts with every kind of white space, special strings, signs and scripts, null and empty ones; runs
    of chunks shorter than a batch and remembered chunks that turn often change nothing."""
    monkeypatch.setattr(tokens, "RUN", 37)
    monkeypatch.setattr(tokens.Known, "BYTES", 20_000)
    own = tokens.Encoder(_tokenizer_assets.path("word_bpe_49k.json"), 1)
    rng = np.random.default_rng(3)
    signs = list("ab Z\t\n\r\x0b\x0c\x1c\x1f\x85\xa0\u3000\u2028é.,!?ñ漢'0123$\x00İß😀")
    texts = ["".join(rng.choice(signs, rng.integers(0, 30))) for _ in range(3000)]
    texts += [None, "", " ", "x<|endoftext|> y", "word " * 500, "same, same, Same;"]
    assert own.ids(texts) == own.ids(pa.array(texts, pa.large_string())) == [own.whole(t or "") + own.tail for t in texts]
    assert own.ids([]) == []


def test_packing_is_whole(spark):
    from tokenizers import Tokenizer

    tok = Tokenizer.from_file(_tokenizer_assets.path("word_bpe_49k.json"))
    texts = {r.doc_id: r.text or "" for r in common.table(spark, D, "documents").collect()}
    by, seq = {}, {}
    for r in packing.op9_packing(spark, D).collect():
        by.setdefault(r.doc_id, []).append(r)
        seq.setdefault(r.sequence_id, []).append(r)
    for i, t in texts.items():
        ids, at = tok.encode(t, add_special_tokens=False).ids + [1], 0
        for r in sorted(by[i], key=lambda r: r.start):
            assert r.start == at and r.doc_tokens == len(ids)
            assert r.ids_crc32 == zlib.crc32(np.array(ids[at : at + r.length], "<u4").tobytes())
            at += r.length
        assert at == len(ids)
    for rows in seq.values():
        at = 0
        for r in sorted(rows, key=lambda r: r.offset):
            assert r.offset == at
            at += r.length
        assert at <= 2048
    assert sum(len(v) > 0 for v in seq.values()) * 2048 * 0.97 < sum(r.length for v in seq.values() for r in v) + 2048 * 8


def test_packing_neighbours_of_hot_texts():
    """Every id counts, those of a hot group and of few documents too: BM25 by brute force."""
    rng = np.random.default_rng(5)
    texts = [rng.integers(10 * (k % 3), 10 * (k % 3) + 40, 30) for k in range(150)] + [np.arange(5)] * 75
    for some in (texts, texts[:6]):
        held = np.bincount(np.concatenate([np.unique(t) for t in some]), minlength=80)
        idf, mean = np.log(1 + (len(some) - held + 0.5) / (held + 0.5)), float(np.mean([len(t) for t in some]))
        shard = packing.Shard(some, idf, mean)
        for seed in (0, len(some) - 1):
            shard.unused[seed] = False
            want = np.zeros(len(some))
            for d, t in enumerate(some):
                tf = np.bincount(t, minlength=80)
                w = idf * tf * (packing.K1 + 1) / (tf + packing.K1 * (1 - packing.B + packing.B * len(t) / mean))
                want[d] = w[np.unique(some[seed])].sum()
            got = list(shard.neighbours(seed))
            assert set(got) == {d for d in range(len(some)) if shard.unused[d] and want[d] > 0}
            assert (np.diff(want[got]) < 1e-4).all()


def test_audio_alignment(spark):
    rate, hop = 8000, 1024

    def song(seed):
        r = np.random.default_rng(seed)
        t = np.arange(int(rate * 0.4)) / rate
        return np.concatenate([np.sin(2 * np.pi * 220 * 2 ** (r.integers(0, 24) / 12) * t) for _ in range(60)])

    a, b = song(1), song(2)
    noisy = a + 0.02 * np.random.default_rng(0).standard_normal(len(a))
    made = {0: a, 1: noisy, 2: a[hop * 20 :], 3: b, 4: a, 5: np.zeros(0)}
    rows = [(i, (np.clip(x, -1.6, 1.6) * 9000).astype("<i2").tobytes()) for i, x in made.items()]
    prints = audio.fingerprints(spark.createDataFrame(rows, "id bigint, audio binary"), "id", "audio", 16, rate, 4096, hop)
    got = {r.id: r for r in audio.search(prints, "id", F.col("id") == 0).collect()}
    found = {m.class_id: m for m in got[0].matches}
    assert got[4].class_id == 0 and got[5].class_id is None and set(found) == {1, 2}
    assert found[1].offset == 0 and found[2].offset == -20 and found[2].bit_error < 0.1


def test_audio_votes_of_all_integers(spark):
    """Alignments against brute force over all integers: short, noisy and repetitive recordings."""
    rng = np.random.default_rng(6)
    base = rng.integers(0, 2**31, 40)
    made = [base, np.repeat(base[:4], [9, 1, 30, 5]), np.repeat(base[:4], [3, 2, 40, 1]), base[10:12], base[11:14]]
    for k in range(30):
        some = base[k % 20 : k % 20 + 2 + k % 9].copy()
        some[rng.random(len(some)) < 0.4] ^= 7
        made.append(some)
    rows = [(k, [int(v) for v in x]) for k, x in enumerate(made)]
    df = spark.createDataFrame(rows, "rep bigint, fp array<int>")
    got = {(r.query, r.rep): (r.offset, r.votes) for r in audio.align(df, df, worst=1.0, least=1, offsets=1).collect()}
    want = {}
    for i, a in rows:
        for j, b in rows:
            votes = Counter(y - x for x, v in enumerate(a) for y, w in enumerate(b) if v == w)
            if i != j and votes:
                want[i, j] = min(votes.items(), key=lambda o: (-o[1], o[0]))
    assert got == want


def test_audio_in_parts_and_without_shuffles(spark, monkeypatch):
    """Small parts of queries and of meetings change nothing; no recording is moved for its alignments."""
    rng = np.random.default_rng(7)
    base = rng.integers(-(2**31), 2**31, 200)
    rows = []
    for k in range(60):
        some = np.concatenate([base[k : k + 20 + k % 30], np.repeat(base[0], k % 7), base[-5:]])
        rows.append((k * 3, [int(v) ^ int(rng.random() < 0.05) for v in some]))
    df = spark.createDataFrame(rows, "rep bigint, fp array<int>").repartition(5)
    asked = df.where("rep % 2 = 0")
    want = sorted(map(tuple, audio.align(asked, df).collect()))
    assert len(want) > 100
    monkeypatch.setattr(audio, "PART", 300)
    local = audio.Asked(*audio.flat_prints(pa.array([r for r, _ in rows]), pa.array([x for _, x in rows], pa.list_(pa.int32()))))
    size, held = local.size, audio.runs(local.flat, local.size)
    whole = [np.concatenate(x) for x in zip(*audio.candidates(local, held, 0, 60, size, 16, 4))]
    monkeypatch.setattr(audio, "HITS", 3)
    parted = [np.concatenate(x) for x in zip(*audio.candidates(local, held, 0, 60, size, 16, 4))]
    assert sorted(zip(*map(np.ndarray.tolist, whole))) == sorted(zip(*map(np.ndarray.tolist, parted)))
    assert sorted(map(tuple, audio.align(asked, df).collect())) == want
    shared = spark.sparkContext.broadcast(local)
    plan = audio.aligned(spark.createDataFrame(rows, "rep bigint, fp array<int>"), shared, 0.1, 16, 4)
    assert "Exchange" not in plan._jdf.queryExecution().executedPlan().toString()


def test_audio_recall_of_noisy_recordings():
    """Of all pairs with an overlap of LEAST integers and at most NOISY differing bits at any offset,
    by brute force over noisy excerpts of documents, at least 0.9 share an integer at their offset."""
    import duckdb

    rng = np.random.default_rng(12)
    texts = [t.encode() for (t,) in duckdb.connect().sql(f"select text from '{D}/documents.parquet' where length(text) > 3000 limit 40").fetchall()]
    pcm = lambda b: audio.packed(audio.chroma(np.frombuffer(b, np.uint8).astype(np.float32) - 128, 8000, 512, 64))
    hit = every = 0
    for t in texts:
        whole = pcm(t)
        for share in (0.002, 0.005, 0.01, 0.02, 0.03):
            x = np.frombuffer(t, np.uint8).copy()
            x[rng.random(len(x)) < share] = 32
            part = pcm(x[64 * int(rng.integers(0, 8)) :].tobytes())
            differ = np.bitwise_count(whole[:, None] ^ part[None, :]).astype(int)
            for o in range(-len(whole), len(part)):
                d = np.diagonal(differ, o)
                if len(d) >= audio.LEAST and d.mean() / 32 <= audio.NOISY:
                    every += 1
                    hit += bool((d == 0).any())
    assert every > 30 and hit / every >= 0.9, (hit, every)


def test_packed_arrays():
    rng = np.random.default_rng(4)
    x = np.unique(rng.integers(0, 2**63, 1001, dtype=np.uint64) * np.uint64(2))
    got = common.unpack(common.pack(common.differences(x), np.empty(0, np.int32), np.array([1.5, -2.0])))
    assert (np.cumsum(got[0], dtype=np.uint64) == x).all() and got[1].dtype == np.int32 and got[2].tolist() == [1.5, -2.0]
    assert common.unpack(b"") == []


def test_block_plan_grows_with_the_input():
    plans = [common.block_plan(10**k) for k in (0, 6, 9, 12, 14)]
    assert plans[0] == (16, 64) and all(a[0] <= b[0] and a[1] <= b[1] for a, b in zip(plans, plans[1:]))
    assert plans[-1][0] < 4_000_000


def test_components_of_a_path_and_a_hub(spark):
    edges = [(k, k + 1) for k in range(40)] + [(100, 101 + k) for k in range(200)]
    df = spark.createDataFrame(edges, "u bigint, v bigint")
    got = {(r.node, r.root) for r in common.components(df).collect()}
    assert got == {(k, 0) for k in range(41)} | {(100 + k, 100) for k in range(201)}


def test_pipeline_stages(spark, tmp_path):
    import corpus_pipeline as P

    now = common.table(spark, D, "documents")
    names = now.columns
    for k, (name, stage) in enumerate(P.STAGES):
        before = now
        stage(spark, now, D).write.parquet(str(tmp_path / name))
        now = spark.read.parquet(str(tmp_path / name))
        if k < len(P.STAGES) - 1:
            assert now.columns == names
        if name == "simhash_near_dedup":
            groups = simhash.near_duplicates(before).groupBy("component_id").count().count()
            assert now.count() == groups
        if name == "substring_dedup":
            assert substring.dedup_substrings(now).where("n_removed > 0").count() == 0
    assert P.run(spark, D).count() == now.count()


CLASH = "doc_id bigint, text string, source string, score double, predicted string, size bigint, copies string, n_words string, kept_text string, gone int, fp int, target string"


@pytest.mark.parametrize("rows", [ODD, []])
def test_pipeline_stages_keep_odd_rows_and_clashing_columns(spark, rows):
    """Nulls, repeats, a long text, an empty table: every stage returns the columns with their values."""
    import corpus_pipeline as P

    data = [(i, t, None if k % 3 else "s", 0.25, "p", 9, "c", "w", "kt", 4, 5, "t") for k, (i, t) in enumerate(rows)]
    df = spark.createDataFrame(data, CLASH)
    for name, stage in P.STAGES[:-1]:
        out = stage(spark, df, D)
        assert out.columns == df.columns, name
        assert {tuple(r)[3:] for r in out.collect()} <= {d[3:] for d in data}, name
    pieces = P.pack_sequences(spark, df, D).collect()
    assert sum(r.start == 0 for r in pieces) == len(rows)
    if rows:
        kept = [r.doc_id for r in P.drop_near_duplicates(spark, df, D).collect()]
        assert kept.count(10) == 0 and kept.count(None) == 2  # 10 repeats 5; null ids stay


def test_pipeline_against_brute_force(spark):
    """Near-dedup, repeats and mixing on planted rows, each stage by its definition."""
    import corpus_pipeline as P

    base = [f"w{k % 97}x{k}" for k in range(60)]
    near = base[:59] + ["other"]
    rows = [(1, " ".join(base), "a"), (2, " ".join(base), "b"), (3, " ".join(near), "a"), (4, "only this one here", "b"), (5, "lead " + " ".join(base[:20]) + " tail", "c")]
    df = spark.createDataFrame(rows, "doc_id bigint, text string, source string")
    fp = {i: simhash.bits_of(t.encode(), 3) for i, t, _ in rows}
    gone = {i for i in fp for j in fp if j < i and (fp[i] ^ fp[j]).bit_count() <= 3}
    assert {r.doc_id for r in P.drop_near_duplicates(spark, df, D).collect()} == set(fp) - gone and 2 in gone
    kept = {r.doc_id: r.text for r in P.drop_repeats(spark, df, D).collect()}
    assert kept[5] == "lead tail" and 2 not in kept and kept[1] == rows[0][1]
    sizes = Counter()
    for _, t, s in rows:
        sizes[s] += len(t.split())
    mixed = Counter(r.doc_id for r in P.mix_sources(spark, df, D).collect())
    assert all(mixed[i] <= 2 for i in fp)
    assert sum(mixed[i] * len(t.split()) for i, t, _ in rows) <= 2 * sum(sizes.values())


def test_arrow_splits_like_bytes():
    texts = ["", None, " a\x0bb\x0c c\r\n", "\x1c a\x1f\x85 x　y", "x", "   ", "a  b", "a\x00b c"]
    b = substring.Block(list(range(len(texts))), pa.array(texts), substring.lengths(13), 32)
    words = [(x or "").encode().split() for x in texts]
    assert b.sizes.tolist() == [len(x) for x in words]
    assert b.different.take(pa.array(b.code)).to_pylist() == sum(words, [])
    assert b.h.tolist() == [xxhash.xxh64_intdigest(w, 7) for w in sum(words, [])]
    assert len(substring.Block([], pa.array([], pa.string()), [13], 32).h) == 0


def test_chunks_in_bulk_are_those_of_the_tokenizer():
    own = tokens.Encoder(_tokenizer_assets.path("word_bpe_49k.json"), 1)
    chunks = ["", "Anly", "anly", "ANLY,", "éauxtioné.", "ÀÖ!?", "86.136.100.97", "don't", "x__y", "#", "über*$", "ßÿ", "ét", "日本"]
    flat, size = own.chunks(pa.array(chunks))
    assert [x.tobytes() for x in np.split(flat, np.cumsum(size)[:-1])] == [own.whole(c) for c in chunks]
    assert len(own.parts) == 10 and len(own.known) == 7  # plain chunks are kept as words and signs alone
