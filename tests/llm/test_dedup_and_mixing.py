import hashlib
import random
import re
from collections import Counter, defaultdict

import numpy as np
import pytest
from pyspark.sql import functions as F

from pathmetric.llm.embedding_dedup import MultiIndex, distinct_vectors, embedding_links, fit_index, tune_visits
from pathmetric.llm.exact_dedup import drop_copies, exact_groups
from pathmetric.llm.line_dedup import drop_common_lines
from pathmetric.llm.minhash import drop_near_copies, near_duplicates
from pathmetric.llm.mixing import mix_sources, source_rates

DOCS = "doc_id long, text string, lang string, source string, n_chars long"
LONG = " ".join(f"w{i % 977}x{i % 13}" for i in range(60_000))


def docs(spark, texts, source=None):
    return spark.createDataFrame([(k, t, "en", (source or {}).get(k, "s"), 1) for k, t in enumerate(texts)], DOCS)


def squeeze(t):
    return re.sub("[\x20\x09-\x0d]+", " ", t or "")


TEXTS = ["a b", "a  b", "a\tb", None, "", " ", "ab", LONG, LONG + "!", LONG.replace(" ", "\n"), "é" * 3000, "é" * 3000, "x" * 4096, "x" * 4097, "x" * 4096]


@pytest.mark.parametrize("bits", [64, 2])
@pytest.mark.parametrize("block", [2048, 7])
def test_exact_groups_against_brute_force(spark, bits, block):
    if block == 7 and bits == 2:
        texts = [t for t in TEXTS if not t or len(t) < 100] + ["abcdefghij" * 3, "abcdefghij" * 3, "abcdefghij" * 2]
    else:
        texts = [t for t in TEXTS if block == 2048 or not t or len(t) < 5000]
    got = {r.doc_id: r for r in exact_groups(docs(spark, texts), block_bytes=block, fingerprint_bits=bits).collect()}
    groups = defaultdict(list)
    for k, t in enumerate(texts):
        groups[squeeze(t)].append(k)
    assert len(got) == len(texts)
    for k, t in enumerate(texts):
        g = groups[squeeze(t)]
        assert (got[k].keep_id, got[k].group_size, got[k].kept) == (min(g), len(g), k == min(g))
        assert got[k].text_sha256 == hashlib.sha256(squeeze(t).encode()).hexdigest()


def test_exact_edges(spark):
    none = spark.createDataFrame([], DOCS)
    assert exact_groups(none).count() == 0 and drop_copies(none).count() == 0
    rows = [(1, "a", None, None, None), (1, "a", None, None, None), (2, None, "x", "y", 3), (None, "a", None, None, 1), (None, "q", None, None, 1)]
    d = spark.createDataFrame(rows, DOCS).withColumn("keep_id", F.lit(9)).withColumn("row", F.lit(1)).withColumn("fp", F.lit(2))
    got = exact_groups(d).collect()
    assert len(got) == 5 and Counter(r.group_size for r in got)[3] == 3
    kept = drop_copies(d)
    assert kept.columns == d.columns and sorted((r.doc_id or 0, r.text or "") for r in kept.collect()) == [(0, "q"), (1, "a"), (2, "")]


def test_mixing_reaches_weights(spark):
    n = 6000
    d = spark.range(n).select(F.col("id").alias("doc_id"), F.lit("t").alias("text"), F.lit("en").alias("lang"), F.when(F.col("id") % 3 > 0, "big").when(F.col("id") % 300 == 0, None).otherwise("small").alias("source"), F.lit(1).cast("long").alias("n_chars"))
    mixed = mix_sources(d)
    c = {r.source: r["count"] for r in mixed.groupBy("source").count().collect()}
    for s, size in (("big", 4000), ("small", 1980), (None, 20)):
        assert abs(c[s] - n / 3) < 5 * np.sqrt(n / 3) * max(1, np.sqrt(n / 3 / size)), s
    again = mix_sources(d.repartition(7))
    key = lambda df: Counter((r.doc_id, r.copy_no) for r in df.collect())
    assert key(mixed) == key(again)
    w = spark.createDataFrame([("big", 3.0), ("small", 1.0), ("gone", 5.0), ("bad", None)], "source string, weight double")
    r = {x.source: x.rate for x in source_rates(d, w).collect()}
    assert r[None] == 0 and abs(r["big"] - 6000 * 0.75 / 4000) < 1e-9
    order = [x.doc_id for x in mixed.filter("source = 'big'").limit(200).collect()]
    assert order != sorted(order)


def test_poisson_counts_follow_the_distribution(spark):
    for rate, n in ((0.3, 20000), (2.5, 20000), (400.0, 200)):
        d = spark.range(n).select(F.col("id").alias("doc_id"), F.lit("s").alias("source"))
        c = [r["count"] for r in mix_sources(d, total_rows=rate * n).groupBy("doc_id").count().collect()]
        c += [0] * (n - len(c))
        assert abs(np.mean(c) - rate) < 5 * np.sqrt(rate / n) and abs(np.var(c) - rate) < rate * 10 / np.sqrt(n)


def test_mixing_edges(spark):
    none = spark.createDataFrame([], DOCS)
    assert mix_sources(none).count() == 0
    d = spark.createDataFrame([(None, None, None, None, None), (1, "", "x", "s", 1), (1, "", "x", "s", 1)], DOCS).withColumn("rate", F.lit(1)).withColumn("copy_no2", F.lit(1))
    out = mix_sources(d, replica_col=None, total_rows=30)
    assert out.columns == d.columns and out.filter("source = 's'").count() % 2 == 0


def near_brute(texts, percent=75):
    low = lambda t: "".join(c.lower() if c.isascii() else c for c in t or "")
    sets = []
    for t in texts:
        w = re.findall("[^\x20\x09-\x0d]+", low(t))
        sets.append({tuple(w[i : i + 5]) for i in range(len(w) - 4)} if len(w) >= 5 else ({tuple(w)} if w else set()))
    root = list(range(len(texts)))

    def find(v):
        while root[v] != v:
            v = root[v]
        return v

    for i in range(len(texts)):
        for j in range(i):
            x = len(sets[i] & sets[j])
            if sets[i] and sets[j] and 100 * x >= percent * (len(sets[i]) + len(sets[j]) - x):
                a, b = find(i), find(j)
                root[max(a, b)] = min(a, b)
    return [len(s) for s in sets], [find(i) for i in range(len(texts))]


def test_near_duplicates_against_brute_force(spark):
    rng = random.Random(3)
    vocab = [f"word{i}" for i in range(400)]
    texts = [None, "", " \n", "Two words", "two  WORDS", "one two three", LONG, LONG + " tail"]
    passage = [rng.choice(vocab) for _ in range(40)]
    for g in range(12):
        base = [rng.choice(vocab) for _ in range(rng.randint(30, 120))]
        texts.append(" ".join(base))
        for _ in range(rng.randint(1, 14)):
            copy = list(base)
            for _ in range(rng.randint(0, 5)):
                copy[rng.randrange(len(copy))] = rng.choice(vocab)
            texts.append(" ".join(copy))
        texts.append(" ".join(passage + [rng.choice(vocab) for _ in range(60)]))
    rng.shuffle(texts)
    n, root = near_brute(texts)
    got = sorted(near_duplicates(docs(spark, texts)).collect())
    assert [r.n_shingles for r in got] == n
    assert [r.component_id for r in got] == root
    assert all(r.kept == (r.doc_id == r.component_id) for r in got)
    out = drop_near_copies(docs(spark, texts))
    assert sorted(r.doc_id for r in out.collect()) == [k for k, r in enumerate(root) if r == k]


def test_large_buckets_are_divided(spark, monkeypatch):
    import pathmetric.llm.minhash as m

    monkeypatch.setattr(m, "BUCKET_ROWS", 4)
    monkeypatch.setattr(m, "BLOCK_DOCS", 3)
    rng = random.Random(5)
    vocab = [f"v{i}" for i in range(300)]
    texts = []
    for _ in range(3):
        base = [rng.choice(vocab) for _ in range(100)]
        for _ in range(20):
            copy = list(base)
            for _ in range(rng.randint(0, 6)):
                copy[rng.randrange(len(copy))] = rng.choice(vocab)
            texts.append(" ".join(copy))
    assert [r.component_id for r in sorted(near_duplicates(docs(spark, texts)).collect())] == near_brute(texts)[1]


def test_near_duplicates_takes_few_shuffles(spark):
    """Each shuffle starts a task a partition even over a few rows: with many partitions their number is the time."""
    passage = " ".join(f"common{i}" for i in range(25))
    texts = [passage + " " + " ".join(f"w{k // 3}x{i}" for i in range(20)) + f" end {k}" for k in range(36)]
    held = {"spark.sql.shuffle.partitions": "17", "spark.sql.adaptive.coalescePartitions.enabled": "false"}
    was = {k: spark.conf.get(k, None) for k in held}
    sc, group = spark.sparkContext, "near-shuffles"
    try:
        for k, v in held.items():
            spark.conf.set(k, v)
        d = docs(spark, texts).repartition(3)
        sc.setJobGroup(group, group)
        got = sorted(near_duplicates(d).collect())
    finally:
        sc.setLocalProperty("spark.jobGroup.id", None)
        for k, v in was.items():
            spark.conf.unset(k) if v is None else spark.conf.set(k, v)
    assert [r.component_id for r in got] == near_brute(texts)[1] and sum(r.kept for r in got) < len(texts)
    told = sc.statusTracker()
    stages = {s for j in told.getJobIdsForGroup(group) for s in told.getJobInfo(j).stageIds}
    wide = [s for s in stages if (i := told.getStageInfo(s)) and i.numTasks >= 17 and i.numCompletedTasks]
    assert 10 <= len(wide) <= 24, len(wide)


def test_near_edges(spark):
    none = spark.createDataFrame([], DOCS)
    assert near_duplicates(none).count() == 0 and drop_near_copies(none).count() == 0
    rows = [(1, "a b c d e f", None, None, None), (1, "a b c d e f", None, None, None), (None, "a b c d e f", None, None, 1), (5, None, "x", "y", 3)]
    d = spark.createDataFrame(rows, DOCS).withColumn("keys", F.lit(9)).withColumn("rep", F.lit(1))
    got = near_duplicates(d).collect()
    assert len(got) == 4 and {r.component_id for r in got if r.doc_id == 1} == {1}


def line_brute(texts, least):
    key = lambda x: "".join(c.lower() if c.isascii() else c for c in x.strip(" \t\n\x0b\x0c\r"))
    lines = [(t or "").split("\n") for t in texts]
    count = Counter(k for ls in lines for k in {key(x) for x in ls} if k)
    return [(len(ls), sum(count[key(x)] >= least for x in ls if key(x)), "\n".join(x for x in ls if not key(x) or count[key(x)] < least)) for ls in lines]


def line_texts():
    rng = random.Random(1)
    common = ["Subscribe NOW ", "é Äh", "  x"]
    out = [None, "", "\n", "\n\n", " \t\n", "Subscribe now", LONG]
    for k in range(60):
        parts = [rng.choice([*common, f"own {k}", "", "tail\r", f"rare {rng.randint(0, 30)}"]) for _ in range(rng.randint(1, 8))]
        out.append("\n".join(parts))
    return out


@pytest.mark.parametrize("way", [10**6, 0])
def test_line_dedup_against_brute_force(spark, way):
    texts = line_texts()
    got = sorted(drop_common_lines(docs(spark, texts).repartition(4), 10, broadcast_keys=way).collect())
    assert [(r.n_lines, r.n_dropped, r.text) for r in got] == [(n, d, t) if r.text is not None else (n, d, None) for r, (n, d, t) in zip(got, line_brute(texts, 10))]


@pytest.mark.parametrize("way", [10**6, 0])
def test_first_occurrence_stays(spark, way):
    d = docs(spark, ["A\nb\na", "a", "c\nA", None])
    got = [r.text for r in sorted(drop_common_lines(d, 2, keep_first=True, broadcast_keys=way).collect())]
    assert got[:3] == ["A\nb", "", "c"]


def test_line_edges(spark):
    none = spark.createDataFrame([], DOCS)
    assert drop_common_lines(none).count() == 0
    d = docs(spark, ["same"] * 12).withColumn("n_lines", F.lit("x")).withColumn("key", F.lit("y"))
    assert {(r.n_dropped, r.text) for r in drop_common_lines(d).collect()} == {(1, "")}


def vector_brute(rows, least=0.93):
    ok = {}
    for i, v, lab in rows:
        if lab is not None and v and all(x is not None and np.isfinite(x) for x in v) and any(v):
            ok[i] = (np.array(v, float) / np.linalg.norm(v), lab)
    links = {i: {j for j in ok if j != i and ok[j][1] == ok[i][1] and len(ok[j][0]) == len(ok[i][0]) and ok[i][0] @ ok[j][0] >= least} for i in ok}
    out = {}
    for i, _, _ in rows:
        seen, stack = {i}, [i]
        while stack:
            for j in links.get(stack.pop(), ()):
                if j not in seen:
                    seen.add(j)
                    stack.append(j)
        out[i] = (len(links.get(i, ())), min(seen))
    return out


def vectors():
    rng = np.random.default_rng(0)
    rows, k = [], 0
    for g in range(60):
        c = rng.normal(size=16)
        for _ in range(rng.integers(1, 12)):
            v = c + rng.normal(size=16) * rng.choice([0.0, 0.1, 0.2, 0.3])
            rows.append((k, [float(np.float32(x)) for x in v], int(g % 3) if g % 7 else None))
            k += 1
    for v in (None, [], [0.0] * 16, [None] + [1.0] * 15, [float("nan")] * 16, [float("inf")] * 16, [1.0, 2.0], [1.0, 2.0], [3.0] * 16, [6.0] * 16):
        rows.append((k, v, 1))
        k += 1
    return rows


def test_embedding_links_against_brute_force(spark):
    rows = vectors()
    df = spark.createDataFrame(rows, "vec_id long, embedding array<float>, label int").withColumn("rep", F.lit("clash"))
    got = {r.vec_id: (r.n_links, r.component_id) for r in embedding_links(df).collect()}
    assert got == vector_brute(rows)
    assert embedding_links(df.limit(0)).count() == 0
    assert embedding_links(df.filter("label is null")).filter("n_links > 0").count() == 0


def test_blocks_and_visits(spark, monkeypatch):
    import pathmetric.llm.embedding_dedup as m

    monkeypatch.setattr(m, "BLOCK_ROWS", 5)
    monkeypatch.setattr(m, "CELL_ROWS", 2)
    rows = vectors()
    df = spark.createDataFrame(rows, "vec_id long, embedding array<float>, label int")
    got = {r.vec_id: (r.n_links, r.component_id) for r in embedding_links(df).collect()}
    want = vector_brute(rows)
    found, all_ = sum(v[0] for v in got.values()), sum(v[0] for v in want.values())
    assert found >= 0.99 * all_ and all(got[k][0] <= want[k][0] for k in want)
    reps = distinct_vectors(df, "vec_id", "embedding", "label").cache()
    index = fit_index(reps, reps.count(), 16)
    visits, links, recall = tune_visits(reps, index, 0.93)
    assert links > 0 and recall >= 0.9 and visits >= 1


def test_traversal_order():
    rng = np.random.default_rng(4)
    index = MultiIndex(6, rng.normal(size=(9, 3)), rng.normal(size=(7, 3)))
    x = rng.normal(size=(20, 6))
    got = index.traverse(x, 12)
    d = ((x[:, None, :3] - index.left) ** 2).sum(2)[:, :, None] + ((x[:, None, 3:] - index.right) ** 2).sum(2)[:, None, :]
    want = np.argsort(d.reshape(20, -1), 1)[:, :12]
    assert (got == want).all()


def test_links_do_not_hang_on_a_sample(spark, monkeypatch):
    import pathmetric.llm.embedding_dedup as m

    monkeypatch.setattr(m, "CELL_ROWS", 1)
    rng = np.random.default_rng(8)
    x = rng.normal(size=(3000, 16))
    far = rng.normal(size=(40, 16))
    far -= (far * x[:40]).sum(1)[:, None] * x[:40] / (x[:40] ** 2).sum(1)[:, None]
    far *= np.linalg.norm(x[:40], axis=1)[:, None] / np.linalg.norm(far, axis=1)[:, None]
    x = np.concatenate([x, x[:40] + 0.38 * far, x[50] + 0.001 * rng.normal(size=(400, 16))])  # cosine 0.935; one large group
    rows = [(k, v.tolist(), 1) for k, v in enumerate(x)]
    df = spark.createDataFrame(rows, "vec_id long, embedding array<double>, label int")
    u = x / np.linalg.norm(x, axis=1)[:, None]
    links = (u @ u.T >= 0.93).sum(1) - 1
    got = {r.vec_id: r.n_links for r in embedding_links(df).collect()}
    assert all(links[3000:3040] > 0) and [got[k] for k in range(len(x))] == links.tolist()


@pytest.mark.parametrize("rows", [1000, 4])
def test_large_buckets_keep_pairs_of_two_collections(spark, monkeypatch, rows):
    import pathmetric.llm.minhash as m

    monkeypatch.setattr(m, "BUCKET_ROWS", rows)
    n = 30
    marks = np.arange(n * m.COLLECTIONS, dtype=np.uint32).reshape(n, -1) + 7
    marks[:, 14:] = 1, 2  # all agree in the last two collections alone
    marks[20:24, 3] = 3  # and some in an earlier one too, whose tables have their own buckets
    same = lambda words: [0x0101010101010101] * words
    facts = spark.createDataFrame(
        [(d, 100, same(4), same(32), marks[d].view(np.int64).tolist()) for d in range(n)],
        "doc_id long, n_shingles long, packed array<long>, bins array<long>, marks array<long>",
    )
    live = spark.createDataFrame(
        [(d, [(c, int(marks[d, c])) for c in (14, 15)]) for d in range(n)], "doc_id long, cells array<struct<i: int, key: long>>"
    )
    members = spark.createDataFrame([(99, 14, 15, d, 0) for d in range(n)], "key long, i int, j int, doc_id long, pivot long")
    comp = {d: 0 if d < 12 else 12 if d < 15 else d for d in range(n)}
    comps = spark.createDataFrame([(d, c) for d, c in comp.items() if c != d or d in (0, 12)], "id long, component long")
    state = m._mixed_buckets(members, comps, m.Scratch(spark))
    got = Counter((r.a, r.b) for r in m._all_partners(state, facts, live, 75).collect())
    early = range(20, 24)
    assert got == Counter((a, b) for a in range(n) for b in range(a) if comp[a] != comp[b] and not (a in early and b in early))


@pytest.mark.parametrize("way", [10**6, 0])
def test_repeated_rows_are_one_document(spark, way):
    """Five documents present twice hold a line: no ten documents; the SQL counts ids too."""
    rows = [(k % 5, f"Shared\nown {k % 5}\nevery", None, None, None) for k in range(10)] + [(k, "every\nx", None, None, None) for k in range(100, 105)]
    rows += [(None, "Shared\nevery", None, None, None)] * 12
    d = spark.createDataFrame(rows, DOCS).repartition(3)
    got = drop_common_lines(d, 10, broadcast_keys=way).collect()
    assert {r.text for r in got if r.doc_id is not None and r.doc_id < 5} == {f"Shared\nown {k}" for k in range(5)}
    assert {(r.text, r.n_dropped) for r in got if r.doc_id is None} == {("Shared", 1)} and len(got) == len(rows)


def test_full_filters_only_suspect_more(spark, monkeypatch):
    import pathmetric.llm.line_dedup as m

    monkeypatch.setattr(m, "LEAST_LOG_BITS", 6)
    monkeypatch.setattr(m, "MOST_LOG_BITS", 6)
    texts = line_texts()
    got = sorted(drop_common_lines(docs(spark, texts).repartition(4), 10).collect())
    assert [(r.n_lines, r.n_dropped, r.text or "") for r in got] == [(n, d, t) for n, d, t in line_brute(texts, 10)]


def test_visits_rise_until_the_recall_is_reached(spark):
    """Vectors without clusters and links at the bound alone: no number of visits is settled for below the target."""
    import pathmetric.llm.embedding_dedup as m

    rng = np.random.default_rng(5)
    x = rng.normal(size=(3000, 24))
    x /= np.linalg.norm(x, axis=1)[:, None]
    df = spark.createDataFrame([(k, v.tolist(), 1) for k, v in enumerate(x)], "vec_id long, embedding array<double>, label int")
    reps = distinct_vectors(df, "vec_id", "embedding", "label").cache()
    index = fit_index(reps, 3000, 24)
    low, high, all_ = (tune_visits(reps, index, 0.93, t) for t in (0.5, 0.99, 1.1 - 0.1))
    assert low.visits < high.visits <= index.cells and low.recall >= 0.5 and high.recall >= 0.99 and all_.recall == 1
    assert low.links == 0  # nothing links: the planted partners tell
    none = MultiIndex(24, rng.normal(size=(4, 12)) * 0.001, rng.normal(size=(4, 12)) * 0.001)
    assert tune_visits(reps, none, 0.0, 1.0).visits == none.cells
    own, partner = m.planted_partners(x[:50], 0.93)
    assert np.allclose((own * partner).sum(1), 0.93) and np.allclose((partner**2).sum(1), 1)


def test_ranks_are_places_of_the_traversal():
    rng = np.random.default_rng(6)
    index = MultiIndex(8, rng.normal(size=(9, 4)), rng.normal(size=(11, 4)))
    x = rng.normal(size=(30, 8))
    order = index.traverse(x, index.cells)
    for place in (0, 5, 98):
        assert (index.rank(x, order[:, place]) == place).all()


def test_vectors_of_rare_lengths_and_repeated_ids(spark):
    rng = np.random.default_rng(7)
    rows = [(k, v.tolist(), "a") for k, v in enumerate(rng.normal(size=(600, 3)))]
    rows += [(1000 + k, [1.0, 0.1 * k], "a") for k in range(20)] + [(2000, [5.0], "b"), (2001, [2.0], "b"), (2002, [-1.0], "b")]
    df = spark.createDataFrame(rows, "vec_id long, embedding array<float>, label string")
    assert {r.vec_id: (r.n_links, r.component_id) for r in embedding_links(df).collect()} == vector_brute([(i, np.float32(v).tolist(), lab) for i, v, lab in rows])
    twice = spark.createDataFrame([(7, [1.0, 2.0], "a")] * 3 + [(8, [1.0, 2.0], "a"), (None, [1.0, 2.0], "a")], "vec_id long, embedding array<float>, label string")
    got = embedding_links(twice).collect()
    assert {(r.vec_id, r.n_links, r.component_id) for r in got if r.vec_id} == {(7, 3, 7), (8, 3, 7)} and len(got) == 5
