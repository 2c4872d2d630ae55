import random
import re

import numpy as np
import xxhash
from helpers import docs, groups_of

from farcell.llm import simhash, vector_dedup
from farcell.llm.common import load
from farcell.llm.graph import components


def plain_fingerprint(text):
    text = re.sub("[A-Z]", lambda m: m[0].lower(), text or "")
    words = re.findall(r"[^\x20\x09-\x0D]+", text)
    if not words:
        return 0
    runs = [" ".join(words[k : k + 3]) for k in range(len(words) - 2)] or [" ".join(words)]
    hashes = [xxhash.xxh64_intdigest(x.encode(), 42) for x in runs]
    return sum(1 << b for b in range(64) if 2 * sum(h >> b & 1 for h in hashes) > len(hashes))


def expected(rows):
    prints = {i: plain_fingerprint(t) for i, t in rows}
    ids = sorted(prints)
    linked = [(a, b) for a in ids for b in ids if a < b and (prints[a] ^ prints[b]).bit_count() <= 3]
    root = groups_of(ids, linked)
    return {(i, f"{prints[i]:016x}", root[i]) for i in ids}


def test_fingerprints_and_groups_equal_brute_force(spark, sf):
    table = load(spark, sf, "documents")
    rows = [(r.doc_id, r.text) for r in table.collect()]
    assert {tuple(r) for r in simhash.near_groups(table).collect()} == expected(rows)


def test_odd_texts(spark):
    texts = [None, "", " \t\n", "one", "ONE", "two words", "É é x É", "a b c", "a  b\x0bc", "a b c d " * 4000, "a b c d " * 4000]
    got = {tuple(r) for r in simhash.near_groups(docs(spark, texts)).collect()}
    assert got == expected(list(enumerate(texts)))


def test_empty_and_null_ids(spark):
    assert simhash.near_groups(docs(spark, [])).collect() == []
    got = simhash.near_groups(docs(spark, ["same text here", "same text here", "other"], [None, 5, None])).collect()
    assert sorted((r.doc_id or -1, r.component_id or -1) for r in got) == [(-1, -1), (-1, 5), (5, 5)]


def test_near_pairs_find_every_pair_within_three_bits(spark):
    random.seed(3)
    base = [random.getrandbits(64) for _ in range(60)]
    made = set(base)
    for b in base:
        for n in (1, 2, 3, 3, 3, 3, 4, 5):
            made.add(b ^ sum(1 << k for k in random.sample(range(64), n)))
    for _ in range(40):  # one wrong bit in each segment
        b = random.choice(base)
        made.add(b ^ 1 << random.randrange(22) ^ 1 << random.randrange(22, 43) ^ 1 << random.randrange(43, 64))
    made = sorted(x - (1 << 64) if x >> 63 else x for x in made)
    got = {(r.a, r.b) for r in simhash.near_pairs(spark.createDataFrame([(x,) for x in made], "bits long")).collect()}
    mask = (1 << 64) - 1
    assert got == {(a, b) for a in made for b in made if a < b and ((a ^ b) & mask).bit_count() <= 3}


def test_golay_words_within_one_bit_share_an_index():
    golay, rng = simhash.Golay(), np.random.default_rng(1)
    words = rng.integers(0, 1 << 23, 500)
    for w in words[:60]:
        rows, near = golay.near(np.array([w]))
        for k in range(23):
            assert golay.index(np.array([w ^ 1 << k]))[0] in near


def test_components_of_a_chain_and_a_star(spark):
    links = [(k, k + 1) for k in range(40)] + [(100, 100 + k) for k in range(1, 60)] + [(7, 7)]
    got = {r.node: r.root for r in components(spark.createDataFrame(links, "a long, b long")).collect()}
    assert got == {k: 0 for k in range(41)} | {100 + k: 100 for k in range(60)}


def plain_vectors(rows):
    good = [(n, i, np.array(v, float), l) for n, (i, v, l) in enumerate(rows) if l is not None and v is not None and len(v) and all(x is not None and np.isfinite(x) for x in v) and any(v)]
    good = [(n, i, v / np.abs(v).max(), l) for n, i, v, l in good]
    linked = [(p, q) for p, _, v, l in good for q, _, w, m in good if p < q and l == m and len(v) == len(w) and v @ w / np.linalg.norm(v) / np.linalg.norm(w) >= 0.98]
    root = groups_of(range(len(rows)), linked)
    least = {}
    for n, r in root.items():
        least[r] = min(least.get(r, rows[n][0]), rows[n][0])
    degree = [sum(n in p for p in linked) for n in range(len(rows))]
    return sorted((rows[n][0], degree[n], least[root[n]], rows[n][0] == least[root[n]]) for n in range(len(rows)))


def test_vectors_equal_brute_force(spark, sf):
    table = load(spark, sf, "embeddings")
    rows = [(r.vec_id, r.embedding, r.label) for r in table.collect()]
    assert sorted(map(tuple, vector_dedup.near_vectors(table).collect())) == plain_vectors(rows)


def test_odd_vectors(spark):
    v = [1.0, 2.0, 3.0, -1.0, 0.5, 0.0, 2.0, 1.0, 4.0]
    near = [x * 2 + 0.01 for x in v]
    rows = [(1, v, 1), (2, v, 1), (2, v, 1), (3, near, 1), (4, v, 2), (5, v, None), (6, None, 1), (7, [0.0] * 9, 1), (8, [1.0, None], 1), (9, [float("nan")] * 9, 1), (10, [float("inf")] * 9, 1), (11, [], 1), (12, v[:4], 1), (13, [-x for x in v], 1), (14, [1e300 * x for x in v[:3]], 3), (15, [1e300 * x * 1.01 for x in v[:3]], 3), (16, [-1e300, 1e300, 1e300], 3),
            (17, [1e-200 * x for x in v], 4), (18, [1e-200 * x for x in near], 4), (19, [1e-200 * x for x in v[::-1]], 4), (20, [1e-310 * x for x in v], 4), (21, [5e-324, 0.0], 5), (22, [1e308, 0.0], 5)]
    table = spark.createDataFrame([(*r, "x", 1) for r in rows], "vec_id long, embedding array<double>, label int, rep string, copies long")
    assert sorted(map(tuple, vector_dedup.near_vectors(table).collect())) == plain_vectors(rows)
    assert vector_dedup.near_vectors(table.limit(0)).collect() == []


def test_grids_of_any_size_give_the_same_links(spark, monkeypatch):
    rng = np.random.default_rng(2)
    base = rng.standard_normal((30, 20))
    rows = [(k, (base[k % 30] + rng.standard_normal(20) * 0.13 * (k % 4)).tolist(), 1) for k in range(150)]
    table, want = spark.createDataFrame(rows, "vec_id long, embedding array<double>, label int"), plain_vectors(rows)
    assert sum(r[1] for r in want) > 50
    for dims in (3, 8):
        monkeypatch.setattr(vector_dedup, "GRID", ((10**9, dims),))
        assert sorted(map(tuple, vector_dedup.near_vectors(table).collect())) == want


def test_near_copies_beyond_the_bit_limit(spark):
    """An edited copy over three bits away goes; a text that shares less than 0.8 of the shingles stays."""
    import random

    import corpus_pipeline

    rng = random.Random(3)
    words = [f"w{rng.randrange(10_000)}" for _ in range(120)]
    near, far = words[:40] + ["changed"] + words[41:80] + ["other"] + words[81:], [w if k % 20 else "x" for k, w in enumerate(words)]
    texts = [" ".join(t) for t in (words, near, near[:-1], far)] + ["", None, "lone text"]
    assert (plain_fingerprint(texts[0]) ^ plain_fingerprint(texts[1])).bit_count() > 3
    kept = corpus_pipeline.near_dedup_stage(spark, docs(spark, texts), "")
    assert kept.columns == docs(spark, []).columns
    assert sorted(r.doc_id for r in kept.collect()) == [0, 3, 4, 6]
    assert corpus_pipeline.near_dedup_stage(spark, docs(spark, []), "").count() == 0


def test_near_copies_against_all_pairs(spark):
    """A cluster of edited copies of one text, texts that share a long passage, and short ones: by all pairs of shingle sets."""
    from test_pipeline import plain_share, plain_shingles

    from farcell.llm.near_copies import near_copies

    rng = random.Random(9)
    word = lambda: f"w{rng.randrange(3000)}"
    base, passage = [word() for _ in range(150)], [word() for _ in range(60)]
    texts = [" ".join(base)]
    for _ in range(40):
        own = list(base)
        for _ in range(rng.randrange(1, 5)):
            own[rng.randrange(150)] = word()
        texts.append(" ".join(own))
    texts += [" ".join(passage + [word() for _ in range(rng.randrange(2, 40))]) for _ in range(40)] + ["one two three", "One  two THREE", "one two", "", None, "x"]
    rows = spark.createDataFrame([(k, k, t) for k, t in enumerate(texts)], "row long, doc_id long, text string")
    gone = {r.gone for r in near_copies(rows).collect()}
    sets = [plain_shingles(t or "") for t in texts]
    near = [(a, b) for a in range(len(texts)) for b in range(a) if plain_share(sets[a], sets[b]) >= 0.8]
    group = groups_of(range(len(texts)), near)
    assert len(gone) > 30 and not any(a not in gone and b not in gone for a, b in near)
    assert all(group[k] != k for k in gone) and all(group[k] not in gone for k in gone)


def test_shingles_do_not_depend_on_blocks(monkeypatch):
    from farcell.llm import near_copies as module

    text = "Some words é and more " * 50 + "x" * 300 + " end  of\tit " + "y" * 90
    want = module.Shingler()(text)
    for size in (16, 50, 64):
        monkeypatch.setattr(module, "BLOCK", size)
        assert (module.Shingler()(text) == want).all() and len(module.Shingler()("")) == 0
    assert len(want) == len({" ".join(text.lower().split()[k : k + 5]) for k in range(len(text.split()) - 4)})


def test_near_dedup_moves_no_text_and_leaves_no_shingle_sets(spark):
    """However many rows go, texts stay in their splits (before, joins with the rows that go shuffled them), and whole shingle sets don't stay on disk."""
    import corpus_pipeline
    from farcell.llm import common

    base = [f"w{k}" for k in range(60)]
    texts = [" ".join(base), " ".join(base[:-1]), " ".join(base[1:]), "other words", "other words", None]
    key, had = "spark.sql.autoBroadcastJoinThreshold", set(common._MADE)
    old = spark.conf.get(key)
    spark.conf.set(key, "-1")
    try:
        kept = corpus_pipeline.near_dedup_stage(spark, docs(spark, texts).repartition(3), "")
        assert "Exchange" not in kept._jdf.queryExecution().executedPlan().toString()
        assert sorted(r.doc_id for r in kept.collect()) == [0, 3, 5]
    finally:
        spark.conf.set(key, old)
    assert not [p for p in common._MADE - had if "near-sets" in p or "near-left" in p]


def test_saved_rows_are_found_by_part(spark):
    from farcell.llm.common import RowFiles, saved_rows

    rows = [p << 33 | k for p in (0, 1, 7, 5000) for k in (0, 3, 4, 1000)]
    files = RowFiles(saved_rows(spark.createDataFrame([(r,) for r in rows + [None]], "gone long").repartition(5), "test"))
    asked = np.array(rows[::-1] + [1, 1001, 2 << 33, 7 << 33 | 5])
    assert files.has(asked).tolist() == [True] * len(rows) + [False] * 4 and len(files.has(asked[:0])) == 0
    none = RowFiles(saved_rows(spark.createDataFrame([], "gone long"), "test"))
    assert not none.has(asked).any()


def test_sketches_never_rule_out_a_near_pair():
    from farcell.llm.near_copies import least_difference, sketch

    rng = np.random.default_rng(4)
    tight = 0
    for n in (1, 2, 31, 32, 33, 500, 3000):
        for m in (1, 30, 34, 64, 600, 3000):
            a = rng.integers(0, 1 << 63, n, np.uint64)
            b = np.unique(np.concatenate([a[: min(n, m)], rng.integers(0, 1 << 63, max(0, m - n), np.uint64)]))
            true = len(set(a.tolist()) ^ set(b.tolist()))
            assert least_difference(sketch(a), sketch(b)) <= true
            c = rng.integers(0, 1 << 63, n, np.uint64)
            tight += n > 30 and least_difference(sketch(a), sketch(c)) > n / 3
    assert least_difference(sketch(a), sketch(a[::-1].copy())) == 0 and tight > 10


def test_other_stages_drop_a_workers_encoder():
    from farcell.llm import common, encode
    from farcell.llm.entries import vocabulary

    encode.encoder(vocabulary()).encode(["some words"])
    common.tidy()
    assert not encode._ENCODERS
