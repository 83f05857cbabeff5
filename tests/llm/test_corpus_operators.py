"""Operators over whole corpora: near-duplicates, sharding, decontamination, mixing, and the pipeline."""

import random
from collections import Counter

import numpy as np
import pytest

import corpus_pipeline
from treejoin.llm import decontaminate, graph, mixing, sharding, simhash
from treejoin.llm.common import load

NONE = "doc_id long, text string"


def components(nodes, linked):
    root = {n: n for n in nodes}

    def find(n):
        while root[n] != n:
            root[n] = root[root[n]]
            n = root[n]
        return n

    for a, b in linked:
        x, y = sorted((find(a), find(b)))
        root[y] = x
    return {n: find(n) for n in nodes}


def test_connected_components(spark):
    r = random.Random(5)
    edges = [(i, i + 1) for i in range(40)] + [(100, k) for k in range(101, 160)] + [(r.randint(200, 260), r.randint(200, 260)) for _ in range(40)] + [(7, 7), (3, 2), (3, 2)]
    got = {x["node"]: x["root"] for x in graph.connected_components(spark.createDataFrame(edges, "a long, b long")).collect()}
    real = [e for e in edges if e[0] != e[1]]
    assert got == components({n for e in real for n in e}, real)
    assert graph.connected_components(spark.createDataFrame([], "a long, b long")).count() == 0


def near_texts():
    r = random.Random(6)
    texts = []
    for _ in range(12):
        words = [f"w{r.randint(0, 400)}" for _ in range(r.choice((4, 60, 700)))]
        texts.append(" ".join(words))
        for _ in range(4):
            copy = list(words)
            copy[r.randrange(len(copy))] = "edited"
            texts.append(" ".join(copy).upper() if r.random() < 0.3 else " ".join(copy))
    return texts + ["", None, " ", "one two", "one two", "ONE two"]


def test_near_duplicates_equal_brute_force(spark):
    texts = near_texts()
    fps = [simhash.fingerprint(t) for t in texts]
    linked = [(i, j) for i in range(len(texts)) for j in range(i) if (fps[i] ^ fps[j]).bit_count() <= 2]
    want = components(range(len(texts)), linked)
    docs = spark.createDataFrame(list(enumerate(texts)), NONE).selectExpr("doc_id", "text", "1 AS fp", "2 AS root")
    got = {r["doc_id"]: r["component_id"] for r in simhash.near_duplicates(docs).collect()}
    assert got == want and len(set(want.values())) < len(texts) - 10
    kept = {r["doc_id"] for r in simhash.keep_one(docs).collect()}
    assert kept == set(want.values())


@pytest.mark.parametrize("radius", [1, 2, 3])
def test_links_lose_no_component(spark, radius):
    r = random.Random(radius)
    base = [r.getrandbits(64) for _ in range(6)]
    fps = {b ^ sum(1 << x for x in r.sample(range(64), r.randint(0, 3))) for b in base for _ in range(8)}
    signed = [f - (f >> 63 << 64) for f in fps]
    got = [(x["a"], x["b"]) for x in simhash.links(spark.createDataFrame([(f,) for f in signed], "fp long"), radius).collect()]
    bits = lambda a, b: ((a ^ b) % (1 << 64)).bit_count()
    assert all(bits(a, b) <= radius for a, b in got)
    want = components(signed, [(a, b) for a in signed for b in signed if a != b and bits(a, b) <= radius])
    assert components(signed, got) == want


def test_keep_one_with_repeated_and_null_ids(spark):
    docs = spark.createDataFrame([(1, "a b c d"), (1, "a b c d"), (2, "a b c d"), (None, "a b c d"), (3, None)], NONE)
    assert Counter(r["doc_id"] for r in simhash.keep_one(docs).collect()) == {1: 1, None: 1, 3: 1}
    assert simhash.keep_one(docs.limit(0)).count() == 0


def test_hypergeometric_draws():
    rng = np.random.default_rng(1)
    big = [sharding.draw_hypergeometric(rng, 10**10, 3 * 10**10, 1000) for _ in range(400)]
    assert abs(np.mean(big) - 250) < 3 and 10 < np.std(big) < 17
    # Against the exact chances, where whole numbers give them.
    from math import comb

    good, bad, drawn = 10**9, 2 * 10**9, 6
    seen = Counter(sharding.draw_hypergeometric(rng, good, bad, drawn) for _ in range(20_000))
    for k in range(7):
        p = comb(good, k) * comb(bad, drawn - k) / comb(good + bad, drawn)
        assert abs(seen[k] / 20_000 - p) < 4 * (p / 20_000) ** 0.5 + 1e-4
    assert {sharding.draw_hypergeometric(rng, 10**12, 0, 5), sharding.draw_hypergeometric(rng, 10**12, 7, 10**12 + 7) - 10**12 + 5} == {5}
    matrix = np.array(sharding.communication_matrix([10, 0, 7, 100], [40, 40, 37], 3))
    assert matrix.sum(1).tolist() == [10, 0, 7, 100] and matrix.sum(0).tolist() == [40, 40, 37]


def test_shards_are_exact_and_uniform(spark):
    df = spark.range(4003).selectExpr("id AS doc_id", "concat('t', id) AS text", "1 AS count", "2 AS hg_key", "9 AS shard")
    rows = sharding.shard(df, 8, seed=1, rows_per_block=128).collect()
    by = {}
    for r in rows:
        by.setdefault(r["shard"], []).append(r["slot"])
    assert sorted(map(len, by.values())) == [500] * 5 + [501] * 3
    assert all(sorted(s) == list(range(len(s))) for s in by.values())
    first = Counter(r["shard"] for r in rows if r["doc_id"] < 800)
    assert all(60 < n < 140 for n in first.values())
    place = np.corrcoef([r["doc_id"] for r in rows], [r["slot"] for r in rows])[0, 1]
    assert abs(place) < 0.08
    assert {(r["doc_id"], r["shard"], r["slot"]) for r in rows} == {(r["doc_id"], r["shard"], r["slot"]) for r in sharding.shard(df.repartition(5), 8, seed=1, rows_per_block=128).collect()}
    other = {(r["doc_id"], r["shard"]) for r in sharding.shard(df, 8, seed=2, rows_per_block=128).collect()}
    assert len(other & {(r["doc_id"], r["shard"]) for r in rows}) < 1000


def odd_columns(spark, texts):
    """Columns whose names hold dots and backticks or repeat, and one that no hash takes."""
    rows = [(i, t, "x", {"k": i}, 1, [i]) for i, t in enumerate(texts)]
    df = spark.createDataFrame(rows, "doc_id long, text string, a string, b map<string,int>, c int, d array<int>")
    return df.toDF("doc_id", "text", "a.b", "`m`", "hg_cuts", "hg_cuts")


def test_operators_on_odd_columns(spark):
    docs = odd_columns(spark, ["one two three four five six", "one two three four five six", None, "", "other words stand here now then"] * 4)
    names = docs.columns
    sharded = sharding.shard(docs, 4)
    assert sharded.columns == [*names, "shard", "slot"] and sorted(Counter(r["shard"] for r in sharded.collect()).values()) == [5] * 4
    labels = spark.createDataFrame([(0, 1, 0), (4, 0, 1)], "doc_id long, quality int, toxic int")
    assert mixing.draw(docs, labels).columns == names and mixing.draw(docs, labels).count() >= 0
    assert mixing.mix(docs, labels).count() == 20
    kept = simhash.keep_one(docs)
    assert kept.columns == names and sorted(r[0] for r in kept.collect()) == [0, 2, 4]
    items = spark.createDataFrame([(1, "other words stand here now then")], "item_id long, text string")
    clean = decontaminate.keep_clean(docs, items)
    assert clean.columns == names and clean.count() == 16
    assert decontaminate.contaminated(docs, items).count() == 4


def test_shards_of_odd_tables(spark):
    same = spark.createDataFrame([(1, "x")] * 20 + [(None, None)] * 3, NONE)
    rows = sharding.shard(same, 8).collect()
    assert len(rows) == 23 and sorted(Counter(r["shard"] for r in rows).values()) == [2] + [3] * 7
    assert sharding.shard(same.limit(0), 8).count() == 0


def test_sharding_query(spark, sf):
    docs = {r["doc_id"]: r["text"] for r in load(spark, sf, "documents").collect()}
    import zlib

    for r in sharding.op7_sharding(spark, sf).collect():
        raw = (docs[r["doc_id"]] or "").encode()
        assert (r["size"], r["text_crc32"], r["law"], r["grown_shard"]) == (len(raw) + 1, zlib.crc32(raw), "rows", None)


def naive_edits(item, run):
    row = [0] * (len(run) + 1)
    for i, x in enumerate(item, 1):
        new = [i]
        for j, y in enumerate(run, 1):
            new.append(min(row[j - 1] + (x != y), row[j] + 1, new[-1] + 1))
        row = new
    return min(row)


def test_least_distance():
    r = random.Random(8)
    for _ in range(200):
        item, run = ([r.randint(1, 4) for _ in range(r.randint(1, 12))] for _ in range(2))
        got, end = decontaminate.least_distance(np.array(item), np.array(run))
        assert got == naive_edits(item, run) and 0 <= end <= len(run)


def test_decontamination_against_brute_force(spark):
    r = random.Random(9)
    vocabulary = [f"v{i}" for i in range(300)]
    items = [(k, " ".join(r.choice(vocabulary) for _ in range(r.randint(8, 40)))) for k in range(25)] + [(90, None), (91, ""), (92, "too short here")]
    texts = []
    for k in range(120):
        words = [r.choice(vocabulary) for _ in range(r.randint(0, 200))]
        if k % 2:
            item = r.choice(items[:25])[1].split()
            for _ in range(r.randint(0, int(0.25 * len(item)))):
                p, kind = r.randrange(len(item)), r.randint(0, 2)
                item[p : p + 1] = [["changed"], [], [item[p], "added"]][kind]
            at = r.randint(0, len(words))
            words[at:at] = item
        texts.append(" ".join(words) if k % 3 else ", ".join(words).upper())
    texts += [None, "", "v1"]
    want = set()
    for i, text in enumerate(texts):
        run = decontaminate.words(text)
        for k, item in items[:25]:
            w = decontaminate.words(item)
            if run and naive_edits(w, run) <= int(0.2 * len(w)):
                want.add((i, k))
    docs = spark.createDataFrame(list(enumerate(texts)), NONE).selectExpr("doc_id", "text", "1 AS item_id", "2 AS n_edits")
    table = spark.createDataFrame(items, "item_id long, text string")
    got = {(r["doc_id"], r["item_id"]) for r in decontaminate.contaminated(docs, table).collect()}
    assert got <= want and len(got) >= 0.9 * len(want) and len(want) > 30
    clean = {r["doc_id"] for r in decontaminate.keep_clean(docs, table).collect()}
    assert clean == set(range(len(texts))) - {i for i, _ in got}
    blocks = {(r["doc_id"], r["item_id"]) for r in decontaminate.contaminated(docs, table, items_per_block=10).collect()}
    assert blocks <= want and len(blocks) >= 0.9 * len(want)
    assert decontaminate.contaminated(docs, table.limit(0)).count() == 0
    assert decontaminate.keep_clean(docs, table.limit(0)).count() == len(texts)
    assert decontaminate.keep_clean(docs.limit(0), table).count() == 0


def test_decontamination_of_short_and_long_items(spark):
    """Items under five words were never found, and one of over 100,000 characters failed the whole job."""
    r = random.Random(21)
    long = [f"long{r.randint(0, 400)}" for _ in range(16_000)]
    copy = [x if r.random() > 0.1 else "edited" for x in long]
    items = spark.createDataFrame([(1, "Forty-two"), (2, "yes"), (3, "the red house"), (4, " ".join(long)), (5, "..."), (6, " ".join(f"m{k}" for k in range(30)))], "item_id long, text string")
    texts = ["it is forty two.", "forty and two", "yes yes", "a red house, the red", "the red HOUSE", "red house", " ".join(copy), " ".join(f"m{k}" for k in range(30)) + " yes", "the red", "house", None]
    docs = spark.createDataFrame(list(enumerate(texts)), NONE)
    got = {(x["doc_id"], x["item_id"]): (x["n_edits"], x["end_word"]) for x in decontaminate.contaminated(docs, items).collect()}
    assert got.pop((6, 4))[0] <= 12
    assert got == {(0, 1): (0, 4), (2, 2): (0, 1), (4, 3): (0, 3), (7, 2): (0, 31), (7, 6): (0, 30)}
    assert {x["doc_id"] for x in decontaminate.keep_clean(docs, items).collect()} == {1, 3, 5, 8, 9, 10}


def test_items_are_found_however_many_there_are(spark):
    """Thousands of items over a small vocabulary, in one very long text: found by their pieces, none tried one by one."""
    import time

    r = random.Random(33)
    vocabulary = [f"v{i}" for i in range(3000)]
    items = [(k, " ".join(r.choice(vocabulary) for _ in range(r.randint(12, 30)))) for k in range(3000)]
    said, run = set(), []
    for _ in range(400):
        run += [r.choice(vocabulary) for _ in range(300)]
        k = r.randrange(len(items))
        words = items[k][1].split()
        for _ in range(int(0.2 * len(words))):
            words[r.randrange(len(words))] = "changed"
        run += words
        said.add(k)
    start = time.perf_counter()
    index = decontaminate.Index(items)
    built = time.perf_counter() - start
    got = {k for _, k, *_ in index.find([" ".join(run)])}
    assert len(got & said) >= 0.9 * len(said) and got <= said
    assert time.perf_counter() - start < 120, built


def naive_rates(n, p, targets, near=1e-6):
    """The least squares by plain projected gradient steps with momentum, to the end."""
    total = n.sum()
    weighted = p * np.sqrt(n)[:, None]
    rate, ahead, t = np.ones(len(n)), np.ones(len(n)), 1.0
    step = 0.9 * total / np.linalg.eigvalsh(weighted.T @ weighted).max()
    for _ in range(30_000):
        slope = p @ (p.T @ (n * ahead) - targets) / total + near * (ahead - 1)
        new = np.maximum(0, ahead - step * slope)
        t2 = (1 + (1 + 4 * t * t) ** 0.5) / 2
        ahead, rate, t = new + (t - 1) / t2 * (new - rate), new, t2
    return rate


def test_mixing_query_against_plain_solver(spark):
    """The query's rates on whole sf0.01 against a solver that knows every document's rate."""
    sf = "/root/testdata/sf0.01"
    rows = mixing.op2_mixing(spark, sf).collect()
    names = [d for d in mixing.TARGETS if f"p_{d}" in rows[0].asDict()]
    n = np.array([r["n_tokens"] for r in rows], dtype=float)
    p = np.array([[r[f"p_{d}"] for d in names] for r in rows])
    rate = np.array([r["rate"] for r in rows])
    share = np.array([mixing.TARGETS[d] for d in names])
    share = share / share.sum()
    targets = share * (n @ p[:, 0]) / share[0]
    best = naive_rates(n, p, targets)
    reach = lambda x: p.T @ (n * x)
    off = lambda x: ((reach(x) - targets) ** 2).sum() / n.sum()
    assert off(rate) <= off(best) + 1e-6 * n.sum() and np.abs(reach(best) - reach(rate)).max() < 0.01 * targets.max()
    assert np.abs(reach(rate) - targets).max() < 0.01 * targets.max() and (np.abs(reach(rate) / targets - 1) < 0.01).all()


def test_rates_meet_targets(spark):
    r = random.Random(10)
    rows = []
    for i in range(600):
        p = np.array([r.random() ** 3 for _ in range(3)]) + 1e-3
        rows.append((r.randint(1, 500), [float(x) for x in p / p.sum()]))
    rates = mixing.fit_rates(spark.createDataFrame(rows, "n_tokens long, p array<double>"), [0.6, 0.3, 0.1], most_steps=60)
    tokens, p = np.array([t for t, _ in rows]), np.array([q for _, q in rows])
    rate = np.ones(len(rows))
    for y in rates.steps:
        rate = np.maximum(0, rate - p @ np.array(y))
    reached = (tokens * rate) @ p
    assert np.allclose(reached, rates.reached, rtol=1e-6)
    assert np.abs(reached / reached.sum() - [0.6, 0.3, 0.1]).max() < 0.01 and rate.min() >= 0


def test_rates_fitted_to_the_end(spark):
    """The defaults, where 15 gradient steps left rare domains at up to 2.3 times their targets (sf0.1)."""
    docs, labels = (load(spark, "/root/testdata/sf0.1", t) for t in ("documents", "labels"))
    _, rates, soft = mixing.fitted(docs, labels)
    assert rates.met and np.allclose(rates.reached, rates.targets, rtol=1e-3)
    rows = soft.select("n_tokens", "p", rates.apply(soft["p"]).alias("rate")).collect()
    p, rate = np.array([r["p"] for r in rows]), np.array([r["rate"] for r in rows])
    assert rate.min() >= 0 and np.allclose((np.array([r["n_tokens"] for r in rows]) * rate) @ p, rates.reached, rtol=1e-6)


def test_rates_where_no_rates_reach_the_targets(spark):
    """Every document has a tenth of the second domain at least, and one in twenty of tokens is asked for."""
    rows = [(100 + k, [0.9 - 0.08 * (k % 10), 0.1 + 0.08 * (k % 10)]) for k in range(200)]
    with pytest.warns(UserWarning, match="no rates reach"):
        rates = mixing.fit_rates(spark.createDataFrame(rows, "n_tokens long, p array<double>"), [0.95, 0.05])
    n, p = np.array([t for t, _ in rows], dtype=float), np.array([q for _, q in rows])
    rate = np.maximum(0, 1 - p @ np.array(rates.steps[0]))
    slope = p @ ((n * rate) @ p - rates.targets) / n.sum()
    assert not rates.met and np.abs(slope[rate > 0]).max() < 1e-4 and slope[rate == 0].min() > 0 and (rate == 0).any()
    with pytest.raises(RuntimeError, match="not optimal"):
        mixing.fit_rates(spark.createDataFrame(rows, "n_tokens long, p array<double>"), [0.95, 0.05], most_steps=2)


def test_a_domain_of_hardly_any_document_leaves_rates_small(spark):
    """One domain with a thousandth of a document: its target can't be met, and no document is repeated for it."""
    r = random.Random(34)
    rows = []
    for _ in range(200):
        p = np.array([r.random() + 1, r.random(), 1e-5 * r.random()])
        rows.append((r.randint(50, 500), [float(x) for x in p / p.sum()]))
    with pytest.warns(UserWarning, match="no rates reach"):
        rates = mixing.fit_rates(spark.createDataFrame(rows, "n_tokens long, p array<double>"), [0.6, 0.3, 0.1])
    rate = np.maximum(0, 1 - np.array([q for _, q in rows]) @ np.array(rates.steps[0]))
    assert rate.max() < 20 and not rates.met


def test_classifier_on_held_out_labels(spark):
    """Fitted on half of the labels of a table that has hundreds of each kind, judged on the other half."""
    from pyspark.sql import functions as F

    docs, labels = (load(spark, "/root/testdata/sf0.1", t) for t in ("documents", "labels"))
    half = F.pmod(F.xxhash64("doc_id"), F.lit(2)) == 0
    learn, judge = labels.where(half), labels.where(~half)
    model = mixing.fit_classifier(docs, learn, mixing.domain_of(learn), list(mixing.TARGETS))
    rows = docs.join(judge, "doc_id").select("toxic", model.posteriors(mixing.words_of(docs)).alias("p")).collect()
    toxic = [k for k, d in enumerate(model.domains) if d.endswith("toxic")]
    said = [sum(r["p"][k] for k in toxic) > 0.5 for r in rows]
    right = sum(s == bool(r["toxic"]) for s, r in zip(said, rows)) / len(rows)
    found = sum(s for s, r in zip(said, rows) if r["toxic"]) / sum(r["toxic"] for r in rows)
    false = sum(s for s, r in zip(said, rows) if not r["toxic"]) / sum(not r["toxic"] for r in rows)
    majority = sum(not r["toxic"] for r in rows) / len(rows)
    # Measured: 0.943 right, 0.52 of the toxic found, on about 200 toxic documents to learn from.
    assert right > majority + 0.03 and found > 0.4 and false < 0.02, (right, majority, found, false)
    assert all(abs(sum(r["p"]) - 1) < 1e-9 for r in rows)


def test_toxic_documents_found_in_each_language(spark):
    """Half of sf0.1's labels held out: words that few labels show count too (none were found but in English)."""
    from pyspark.sql import functions as F

    docs, labels = (load(spark, "/root/testdata/sf0.1", t) for t in ("documents", "labels"))
    half = F.pmod(F.xxhash64("doc_id"), F.lit(2)) == 0
    learn, judge = labels.where(half), labels.where(~half)
    model = mixing.fit_classifier(docs, learn, mixing.domain_of(learn), list(mixing.TARGETS))
    toxic = sum(F.get("p", F.lit(k)) for k, d in enumerate(model.domains) if d.endswith("toxic")) > 0.5
    said = docs.join(judge, "doc_id").select("lang", "toxic", model.posteriors(mixing.words_of(docs)).alias("p")).groupBy("lang", "toxic").agg(F.avg(toxic.cast("int")).alias("said")).collect()
    share = {(r["lang"], r["toxic"]): r["said"] for r in said}
    # Measured: 0.91, 0.84, 0.92 and 0.40 (8 of 20; 13 to learn from), and 0.006, 0.018, 0.008 and 0 of the others.
    assert share["en", 1] > 0.85 and share["de", 1] > 0.7 and share["fr", 1] > 0.8 and share["es", 1] > 0.25, share
    assert all(share[x, 0] < 0.03 for x in ("en", "de", "fr", "es")), share


def test_word_table_finds_chosen_words_only(spark):
    from pyspark.sql import functions as F

    words = [r["h"] for r in spark.range(3000).select(F.xxhash64("id").alias("h")).collect()]
    words.append(words[0] ^ 1 << 44)  # the same place and bucket in the smallest table
    chosen = words[:1500] + [words[-1], -1, 5]
    found = mixing.WordTable.of(chosen).hits(F.col("h"))
    got = spark.createDataFrame([(words + [-1, 0, -1, 5],), ([],)], "h array<long>").select(found.alias("i")).collect()
    assert [[chosen[i - 1] for i in r["i"]] for r in got] == [chosen, []]


def test_mixing_draws_by_rate(spark, sf):
    docs, labels = load(spark, sf, "documents"), load(spark, sf, "labels")
    assert all(r["rate"] >= 0 for r in mixing.mix(docs, labels).collect())
    drawn = mixing.draw(docs, labels)
    assert drawn.columns == docs.columns and sorted(map(tuple, drawn.collect()), key=str) == sorted(map(tuple, mixing.draw(docs, labels).collect()), key=str)
    bare = mixing.mix(docs, labels.limit(0)).collect()
    assert all(r["p_good"] == 1.0 for r in bare)
    assert mixing.mix(docs.limit(0), labels).count() == 0


def test_mixing_takes_nulls(spark):
    docs = spark.createDataFrame([(1, None), (2, ""), (None, "good words"), (3, "bad moron words"), (3, "bad moron words")], NONE)
    labels = spark.createDataFrame([(1, 1, 0), (3, 1, 1), (None, 1, 1), (2, None, None), (7, 0, 0)], "doc_id long, quality int, toxic int")
    assert mixing.mix(docs, labels).count() == 5
    mixing.draw(docs, labels).collect()


def test_pipeline_stages_and_columns(spark, sf):
    docs = load(spark, sf, "documents")
    names = docs.columns
    n = docs.count()
    for k, (_, stage) in enumerate(corpus_pipeline.STAGES):
        path = f"{spark.sparkContext._jsc.sc().getCheckpointDir().get()}/stage{k}"
        stage(spark, docs, sf).write.mode("overwrite").parquet(path)
        docs = spark.read.parquet(path)
        if k < len(corpus_pipeline.STAGES) - 1:
            assert docs.columns == names
    assert 0 < docs.count() <= 2 * n and {"shard", "slot"} <= set(docs.columns)
    assert corpus_pipeline.run(spark, sf).count() == docs.count()
