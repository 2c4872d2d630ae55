"""Packing, token files, and the pipeline's stages against brute force on small tables."""

import random
import re
import tracemalloc
import zlib
from array import array
from collections import defaultdict
from types import SimpleNamespace

import pyarrow as pa
import pytest
from helpers import docs, groups_of
from test_dedup import plain_fingerprint
from test_scans import plain_personal

import corpus_pipeline
from farcell.llm import packing, simhash, token_files
from farcell.llm.common import load, scratch, written
from farcell.llm.encode import Encoder
from farcell.llm.entries import vocabulary

ODD = [None, "", " ", "a", "word " * 9000, "é  è\n\n x", "same", "same", "it's <|endoftext|> we'll"]
IDS = [3, 1, 2, None, 5, 6, 7, 7, 4]


@pytest.fixture(scope="module")
def plain():
    from tokenizers import Tokenizer

    t = Tokenizer.from_file(vocabulary())
    t.encode_special_tokens = True
    return lambda text: t.encode(text or "", add_special_tokens=False).ids + [0]


def crc(ids):
    return zlib.crc32(array("I", ids).tobytes())


def test_encoder_equals_whole_texts(plain):
    e = Encoder(vocabulary())
    texts = ["  a b", "a  b c ", "a \n b", "Aé. b", "a ... b", "x a.. ,b 12.", "a ª² b٣", "\tx y", "a b\n", "é è \x1c b", "a \x85b", "don't we'll, they've; (x) y!?", "日本 語 , と"]
    for _ in range(2):  # new, then from the cache
        for text, ids in zip(texts, e.encode(texts)):
            assert list(array("I", ids)) + [0] == plain(text)


def check_tokens(spark, table, plain):
    path = scratch(spark, "tokens")
    manifest = token_files.write_token_files(table, path, vocabulary(), seq_len=32, shards=3)
    got = token_files.read_token_files(manifest, path).collect()
    rows = sorted(table.collect(), key=lambda r: (r.doc_id is not None, r.doc_id or 0))
    at = 0
    by_start = {r.start: r for r in got}
    assert len(by_start) == len(got) == len(rows)
    for start in sorted(by_start):
        r = by_start[start]
        assert start == at
        at += r.n_tokens
    assert [by_start[s].doc_id for s in sorted(by_start)] == [r.doc_id for r in rows]
    assert sorted(r.ids_crc32 for r in got) == sorted(crc(plain(r.text)) for r in rows)
    assert sorted(map(tuple, token_files.read_manifest(spark, path).collect())) == sorted(map(tuple, manifest.collect()))
    whole = [x for s in sorted(manifest.collect()) for x in token_files.read_positions(path, s.shard, 0, s.n_tokens)]
    for start in (0, at // 3, max(0, at - 7)):  # across shards, and past the end
        assert list(token_files.read_ids(path, start, at // 2)) == whole[start : start + at // 2]
    for shard in manifest.collect():
        own = token_files.read_positions(path, shard.shard, 0, shard.n_tokens)
        n = max(0, min(70, shard.n_tokens - 5))
        assert list(token_files.read_positions(path, shard.shard, 5, n)) == list(own[5 : 5 + n]) and own[-1] == 0


def test_token_files(spark, sf, plain):
    check_tokens(spark, load(spark, sf, "documents"), plain)
    check_tokens(spark, docs(spark, ODD, IDS), plain)
    check_tokens(spark, docs(spark, []), plain)


def check_packing(got, rows, plain, capacity=2048):
    ids = defaultdict(list)
    for r in rows:
        ids[r.doc_id].append(plain(r.text))
    used, pieces = defaultdict(list), defaultdict(list)
    for r in got:
        assert any(crc(x[r.start : r.start + r.length]) == r.ids_crc32 and len(x[r.start : r.start + r.length]) == r.length for x in ids[r.doc_id])
        used[r.sequence_id].append((r.offset, r.length))
        pieces[r.doc_id].append((r.piece, r.start, r.length))
    for own in used.values():
        end = 0
        for offset, length in sorted(own):
            assert offset == end
            end += length
        assert end <= capacity
    want = {i: sorted((k, *p) for x in xs for k, p in enumerate(packing.cut(len(x), capacity))) for i, xs in ids.items()}
    assert {i: sorted(p) for i, p in pieces.items()} == want
    return len(used), sum(len(x) for xs in ids.values() for x in xs)


def test_packing(spark, sf, plain):
    table = load(spark, sf, "documents")
    sequences, tokens = check_packing(packing.pack(table, vocabulary()).collect(), table.collect(), plain)
    assert sequences <= -(-tokens // 2048) + 1
    odd = docs(spark, ODD, IDS)
    check_packing(packing.pack(odd, vocabulary(), capacity=64).collect(), odd.collect(), plain, 64)
    assert packing.pack(docs(spark, []), vocabulary()).collect() == []


def test_plan_is_best_fit():
    slots = packing.plan({7: 3, 5: 2, 3: 4, 2: 1}, 10)
    fill = defaultdict(int)
    for length, low, high, first, offset in slots:
        for r in range(high - low):
            assert fill[first + r] == offset
            fill[first + r] += length
    assert sorted(fill.values()) == [5, 10, 10, 10, 10] or sum(fill.values()) == 45 and max(fill.values()) <= 10 and len(fill) == 5


def test_one_of_each_group(spark):
    texts = ["a b c d e f", "a b c d e f", "other words here now", None, "", "a b c d e f", "lone"]
    table = docs(spark, texts, [9, 4, 7, 8, 2, None, None])
    got = simhash.one_of_each_group(table)
    assert got.columns == table.columns and sorted(map(str, (r.doc_id for r in got.collect()))) == ["2", "4", "7", "None"]
    assert simhash.one_of_each_group(docs(spark, ["x y z", "x y z", "p q r"], [1, 1, 1])).count() == 2


def plain_shingles(text):
    words = re.split("[ \\t\\n\\x0b\\x0c\\r]+", text.lower().strip(" \t\n\x0b\x0c\r"))
    return {" ".join(words[k : k + 5]) for k in range(max(1, len(words) - 4))} if words != [""] else set()


def plain_share(a, b):
    return len(a & b) / len(a | b) if a and b else 0.0


def test_pipeline_stages_against_brute_force(spark, sf, plain):
    table = load(spark, sf, "documents")
    columns = table.columns
    rows = {r.doc_id: r for r in table.collect()}
    kept = written(corpus_pipeline.STAGES[0][1](spark, table, sf), "t0")
    assert kept.columns == columns and {r.doc_id for r in kept.collect()} == {i for i, r in rows.items() if any(map(str.isalpha, r.text))}
    first = {r.doc_id for r in kept.collect()}
    kept = written(corpus_pipeline.STAGES[1][1](spark, kept, sf), "t1")
    prints = {i: plain_fingerprint(rows[i].text) for i in first}
    root = groups_of(sorted(first), [(a, b) for a in first for b in first if a < b and (prints[a] ^ prints[b]).bit_count() <= 3])
    second = {r.doc_id for r in kept.collect()}
    assert kept.columns == columns
    # one of each SimHash group, and of these none that is near to another kept one in five-word shingles; who goes has a near one
    single = {i for i in first if root[i] == i}
    sets = {i: plain_shingles(rows[i].text) for i in single}
    near = {(a, b) for a in single for b in single if a < b and plain_share(sets[a], sets[b]) >= 0.8}
    assert second <= single and not any(a in second and b in second for a, b in near)
    group = groups_of(sorted(single), near)
    assert all(group[i] != i and group[i] in second for i in single - second)
    kept = written(corpus_pipeline.STAGES[2][1](spark, kept, sf), "t2")
    third = {r.doc_id: r for r in kept.collect()}
    items = [" ".join(r.text.split()) for r in load(spark, sf, "benchmark").collect()]
    assert kept.columns == columns and not any(item in " ".join(r.text.split()) for r in third.values() for item in items)
    assert len(third) >= len(second) - 30
    kept = written(corpus_pipeline.STAGES[3][1](spark, kept, sf), "t3")
    fourth = {r.doc_id: r for r in kept.collect()}
    assert kept.columns == columns and fourth.keys() == third.keys()
    for i, r in fourth.items():
        spans = plain_personal(third[i].text)
        assert not any(third[i].text[a:b] in r.text for _, a, b in spans) and r.n_chars == len(r.text)
        assert spans or r.text == third[i].text
    got = corpus_pipeline.STAGES[4][1](spark, kept, sf).collect()
    check_packing(got, fourth.values(), plain)
    assert len(corpus_pipeline.run(spark, sf).collect()) == len(got)


def test_words_of_one_call_are_cut_by_their_bytes(plain):
    e = Encoder(vocabulary())
    words = ["a", "é", "word", "日本語", "ß", "unlikelyword" * 3, "ñandú"] * 200 + [f"w{'x' * k}" for k in range(40)]
    got = e._words(words)  # over several calls of the library
    assert {w: list(array("I", ids)) + [0] for w, ids in got.items()} == {w: plain(" " + w) for w in set(words)}
    assert e._words([]) == {}


def test_encoder_keeps_pieces_that_come_again(plain):
    e = Encoder(vocabulary())
    words = random.Random(1).sample([a + b + c for a in "abcdefghij" for b in ("", "é", "ou", "str") for c in ("ing", "zq", "mm,", "7")], 120)
    often, rare = words[:20], words[20:]
    for k in range(5):  # new, met, kept, kept, kept
        texts = [" ".join(["x", *often, *rare[20 * k : 20 * k + 20]])]
        assert [list(array("I", ids)) + [0] for ids in e.encode(texts)] == [plain(t) for t in texts]
    assert set(often) <= e.known.keys() and len(set(rare) & e.known.keys()) <= 2  # two pieces seldom share a place


def test_packing_holds_the_words_of_few_texts(monkeypatch, plain):
    """A task's Python memory beside the encoder's cache, over a full Arrow batch of texts."""
    monkeypatch.setattr(packing, "id_and_text", lambda *_: SimpleNamespace(mapInArrow=lambda run, schema: run))
    monkeypatch.setattr(packing, "TaskContext", SimpleNamespace(get=lambda: SimpleNamespace(partitionId=lambda: 0)))
    rng = random.Random(2)
    words = ["".join(rng.choices("abcdefghijklmnop", k=4)) for _ in range(2000)]
    texts = [" ".join(rng.choices(words, k=600)) for _ in range(1000)]
    batch = pa.RecordBatch.from_pydict({"doc_id": pa.array(range(1000), pa.int64()), "text": texts})
    run = packing.encode_pieces(None, vocabulary())
    for _ in run(iter([batch])):  # the encoder and its cache
        pass
    tracemalloc.start()
    got = [r for out in run(iter([batch])) for r in out.to_pylist()]
    most = tracemalloc.get_traced_memory()[1]
    tracemalloc.stop()
    assert [r["ids_crc32"] for r in got[:3]] == [crc(plain(t)) for t in texts[:3]] and len({r["doc_id"] for r in got}) == 1000
    assert most < 25_000_000


def test_stages_begin_with_small_heaps(spark, sf, monkeypatch):
    """Each stage behind the first has the driver's heap collected, and in a task the executor's (in local mode both are one)."""

    def collections():
        beans = spark.sparkContext._jvm.java.lang.management.ManagementFactory.getGarbageCollectorMXBeans()
        return sum(b.getCollectionCount() for b in beans if "Old" in b.getName() or "MarkSweep" in b.getName())

    for name in ("one_of_each_group", "without_contaminated", "redacted", "pack"):
        monkeypatch.setattr(corpus_pipeline, name, lambda table, *_, **__: table)
    table = docs(spark, ["a"])
    for _, stage in corpus_pipeline.STAGES[1:]:
        before = collections()
        stage(spark, table, sf)
        assert collections() >= before + 2
