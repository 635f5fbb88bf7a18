"""Near copies of the pipeline against brute force over all pairs, on planted copies."""

import random

import corpus_pipeline
from graphplace.llm import near_copies


def words(rng, n):
    return [f"w{rng.randrange(5000)}" for _ in range(n)]


def planted():
    """Texts with copies of them that have some words changed, on both sides of the similarity; a line that all of a group share; tiny texts."""
    rng, texts = random.Random(3), ["", " \n", "one two", "One  two", "one two three", "a b c d e", "a b c d e f"]
    for n in (12, 40, 90, 300):
        for _ in range(8):
            base = words(rng, n)
            texts.append(" ".join(base))
            for changes in (1, 2, 3, max(1, n // 45), n // 12):
                copy = list(base)
                for i in rng.sample(range(n), min(n, changes)):
                    copy[i] = "changed%d" % rng.randrange(99)
                texts.append(" ".join(copy))
    line = words(rng, 30)
    texts += [" ".join(line + words(rng, k)) for k in range(12)]
    chain = words(rng, 60)  # each is near the next one, the ends are not near
    texts += [" ".join(chain[k : k + 40]) for k in range(0, 20, 4)]
    return texts


def brute(texts):
    sets = [set(near_copies.shingles(t).tolist()) for t in texts]
    group = list(range(len(texts)))
    pairs = {(i, j) for i in range(len(sets)) for j in range(i) if 5 * len(sets[i] & sets[j]) >= 4 * len(sets[i] | sets[j])}
    for _ in texts:
        for i, j in pairs:
            group[i] = group[j] = min(group[i], group[j])
    return pairs, group


def test_all_near_copies_are_found(spark):
    texts = planted()
    pairs, group = brute(texts)
    docs = spark.createDataFrame(list(enumerate(texts)), "doc_id long, text string").repartition(3)
    got = {r["doc_id"]: r["component"] for r in near_copies.near_duplicates(docs).collect()}
    assert len(pairs) > 50 and len(got) == len(texts)
    assert all((got[i] == got[j]) == (group[i] == group[j]) for i in got for j in got)


def test_pipeline_drops_near_copies(spark, sf):
    texts = planted()
    docs = spark.createDataFrame(list(enumerate(texts)), "doc_id long, text string")
    kept = {r["doc_id"] for r in corpus_pipeline.keep_one_of_near_copies(spark, docs, sf).collect()}
    assert kept == set(brute(texts)[1])


def test_order_of_anchors_changes_no_result(spark, monkeypatch):
    docs = spark.createDataFrame(list(enumerate(planted())), "doc_id long, text string")
    got = {tuple(r) for r in near_copies.near_copies(docs)[1].collect()}
    monkeypatch.setattr(near_copies, "FREQUENT", 1)
    monkeypatch.setattr(near_copies, "FIRST", 1)
    assert {tuple(r) for r in near_copies.near_copies(docs)[1].collect()} == got


def test_rows_with_null_or_repeated_ids_are_kept(spark, sf):
    rng = random.Random(4)
    a, b, c, d, e = (" ".join(words(rng, 50)) for _ in range(5))
    rows = [
        (None, a), (None, b), (None, c), (None, c), (None, None), (None, ""),  # unrelated texts without ids, repeats
        (1, d), (2, d + " more"), (2, e), (2, "alone"), (2, "alone"), (3, d),  # an id on texts of several components
    ]
    docs = spark.createDataFrame(rows, "doc_id long, text string").repartition(4)
    kept = [(r["doc_id"], r["text"] or "") for r in corpus_pipeline.keep_one_of_near_copies(spark, docs, sf).collect()]
    assert sorted(kept, key=str) == sorted([(None, a), (None, b), (None, c), (None, ""), (1, d), (2, e), (2, "alone")], key=str)


def test_simhash_proposes_and_the_exact_check_follows(spark):
    """Fingerprints of operator 7 propose: equal ones and those that link, and no others."""
    prints = spark.createDataFrame([(1, 0), (2, 0), (3, 0), (4, 3), (5, 7), (6, 0xFFFF), (7, 0xFFFF)], "node long, fp long").coalesce(1)
    assert {tuple(r) for r in near_copies.simhash_pairs(prints).collect()} == {(1, 2), (1, 3), (1, 4), (4, 5), (6, 7)}


def test_pipeline_asks_simhash(spark, monkeypatch):
    asked = []
    known = near_copies.simhash_pairs
    monkeypatch.setattr(near_copies, "simhash_pairs", lambda prints: asked.append(1) or known(prints))
    docs = spark.createDataFrame([(i, t) for i, t in enumerate(["a b c d e f g", "a b  c d e f g", "other words stand here now"])], "doc_id long, text string").coalesce(1)
    assert {r["doc_id"] for r in corpus_pipeline.keep_one_of_near_copies(spark, docs, "").collect()} == {0, 2} and asked


def changed_sets(rng, copies, edits):
    """Sets of 146 numbers: copies of one in which some runs of five are replaced by small numbers of their own, and which so come first."""
    out = []
    for node in range(copies):
        runs = rng.sample(range(29), edits(node))
        out.append({10**9 + i for i in range(146) if i // 5 not in runs} | {10**4 * node + i for i in range(5 * len(runs))})
    return out


def anchors_of(spark, sets):
    rows = [(k, len(s), at, token, k) for k, s in enumerate(sets) for at, token in enumerate(sorted(s)[: near_copies.prefix_length(len(s))])]
    return spark.createDataFrame(rows, "node long, size int, at int, token long, label long").coalesce(2)


def test_much_changed_copies_make_no_pairs_of_a_group(spark):
    """Copies of one text with four or more changes share anchors, but none that leaves enough for the similarity."""
    told = anchors_of(spark, changed_sets(random.Random(5), 200, lambda node: 4 + node % 2))
    shared = told.groupBy("token").count().collect()
    assert sum(r["count"] * (r["count"] - 1) // 2 for r in shared) > 50_000
    assert near_copies.crossing(told).count() == 0


def test_crossing_loses_no_near_copy(spark):
    rng = random.Random(6)
    sets = changed_sets(rng, 60, lambda node: node % 5)
    for s in list(sets):  # sizes on both sides of the similarity
        sets.append(set(rng.sample(sorted(s), rng.randrange(100, len(s)))) | {2 * 10**9 + i for i in range(rng.randrange(12))})
    near = {(i, j) for j in range(len(sets)) for i in range(j) if 5 * len(sets[i] & sets[j]) >= 4 * len(sets[i] | sets[j])}
    assert len(near) > 100 and near <= {tuple(r) for r in near_copies.crossing(anchors_of(spark, sets)).collect()}


def test_copies_meet_one_with_few_changes_first(spark):
    sets = changed_sets(random.Random(7), 80, lambda node: 3 if node != 40 else 0)
    assert {(min(k, 40), max(k, 40)) for k in range(80) if k != 40} <= {tuple(r) for r in near_copies._first_pairs(anchors_of(spark, sets), 0).collect()}
