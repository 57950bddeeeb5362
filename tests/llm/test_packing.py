import random

import numpy as np

from arrivalcast.llm import packing
from arrivalcast.llm.shared import saved


def plain_best_fit(sizes, capacity):
    """Rows by a linear search for the fullest row with room."""
    left, rows = [], []
    for i in sorted(range(len(sizes)), key=lambda k: -sizes[k]):
        fits = [r for r in left if r >= sizes[i]]
        if fits:
            r = min(fits)
            k = max(k for k, x in enumerate(left) if x == r)
        else:
            left.append(capacity)
            rows.append([])
            k = len(rows) - 1
        left[k] -= sizes[i]
        rows[k].append(i)
    return rows, left


def test_best_fit_matches_linear_search():
    rng = random.Random(0)
    for capacity in (1, 7, 64, 100, 2048):
        for n in (0, 1, 50, 300):
            sizes = [rng.randint(1, capacity) for _ in range(n)]
            rows = packing.best_fit(sizes, capacity)
            want, left = plain_best_fit(sizes, capacity)
            assert len(rows) == len(want)
            assert sorted(i for r in rows for i in r) == list(range(n))
            assert sorted(capacity - sum(sizes[i] for i in r) for r in rows) == sorted(left)


def test_round_trip(spark):
    rng = random.Random(2)
    texts = {0: "", 1: "a", 2: "déjà vu ☃ " * 3000, 3: " \n\t x", 4: "x\x00y", 9: None}
    for i in range(10, 60):
        texts[i] = "".join(rng.choice("ab cé\n1!") for _ in range(rng.randrange(600)))
    docs = spark.createDataFrame([(i, t, 0) for i, t in texts.items()], "doc_id long, text string, shard int")
    packed = packing.pack(docs, sequence=128, shard_bytes=20_000)
    rows = packed.collect()
    for r in rows:
        assert len(r.input_ids) == 256 and r.cu_seqlens[0] == 0 and r.cu_seqlens[-1] == r.n_tokens <= 128
        assert r.position_resets == r.cu_seqlens[:-1] and len(r.doc_ids) == len(r.parts) == len(r.position_resets)
        assert (np.frombuffer(r.input_ids, "<u2")[r.n_tokens :] == packing.END_OF_TEXT).all()
    back = {r.doc_id: r.text for r in packing.unpack(packed).collect()}
    assert back == {i: t or "" for i, t in texts.items()}
    assert sorted(map(tuple, (r[:4] for r in rows))) == sorted(map(tuple, (r[:4] for r in packing.pack(docs.repartition(5), sequence=128, shard_bytes=20_000).collect())))


def test_edge_cases(spark):
    assert packing.pack(spark.createDataFrame([], "doc_id long, text string")).count() == 0
    rows = packing.pack(spark.createDataFrame([(None, None), (1, "a"), (1, "a")], "doc_id long, text string")).collect()
    assert sum(len(r.doc_ids) for r in rows) == 3


def test_shards_follow_the_order_of_the_input(spark):
    rng = random.Random(4)
    ids = list(range(2000))
    rng.shuffle(ids)
    ids += ids[:300]  # copies of a document at different times
    rows = [(k, i, "".join(rng.choice("ab c") for _ in range(rng.randrange(200)))) for k, i in enumerate(ids)]
    docs = spark.createDataFrame(rows, "k long, doc_id long, text string").repartition(7).orderBy("k").select("doc_id", "text")
    shards = {}
    for r in packing.pack(saved(docs, "mixed"), sequence=128, shard_bytes=10_000, ordered=True).collect():
        for i, p in zip(r.doc_ids, r.parts):
            if not p:
                shards.setdefault(r.shard, []).append(i)
    assert len(shards) > 10
    at = 0
    for s in sorted(shards):
        assert sorted(shards[s]) == sorted(ids[at : at + len(shards[s])])
        at += len(shards[s])
    assert at == len(ids)


def test_long_runs_of_blanks(spark):
    encoding = packing.encoder(packing.VOCABULARY)
    rng = random.Random(8)
    for _ in range(60):  # runs that the tokenizer can still hold: same ids as without cutting
        text = "".join(rng.choice(["a", " b", "1!", "\n" * 10_000, " " * 10_001, " \t" * 6_000, "\u3000" * 10_000, "\x1f" * 10_000, " "]) for _ in range(rng.randrange(6)))
        assert packing.encoded(encoding, text).tolist() == encoding.encode(text, disallowed_special=())
    texts = {1: "a" + " " * 1_000_000 + "b", 2: "\n" * 1_200_000}
    packed = packing.pack(spark.createDataFrame(list(texts.items()), "doc_id long, text string"))
    assert {r.doc_id: r.text for r in packing.unpack(packed).collect()} == texts


def plain_pack(rows, sequence, shard_bytes):
    """(doc_id, part, ids) of each packed row by shard, from a plain reading of the docstrings."""
    encoding = packing.encoder(packing.VOCABULARY)
    out = []
    for i, text in rows:
        ids = [*encoding.encode(text or "", disallowed_special=()), packing.END_OF_TEXT]
        out += [(i, k // sequence, ids[k : k + sequence]) for k in range(0, len(ids), sequence)]
    return out


def test_every_piece_is_packed_once_and_as_tightly_as_a_linear_search(spark):
    rng = random.Random(11)
    rows = [(i, "".join(rng.choice("ab c\n") for _ in range(rng.randrange(900)))) for i in range(120)] + [(None, None)] * 5 + [(7, "twice"), (7, "twice")]
    packed = packing.pack(spark.createDataFrame(rows, "doc_id long, text string"), sequence=64, shard_bytes=8_000).collect()
    found = [(i, p, np.frombuffer(r.input_ids, "<u2")[a:b].tolist()) for r in packed for i, p, a, b in zip(r.doc_ids, r.parts, r.cu_seqlens, r.cu_seqlens[1:])]
    assert sorted(found, key=str) == sorted(plain_pack(rows, 64, 8_000), key=str)
    for shard in {r.shard for r in packed}:
        own = [r for r in packed if r.shard == shard]
        sizes = [b - a for r in own for a, b in zip(r.cu_seqlens, r.cu_seqlens[1:])]
        _, left = plain_best_fit(sizes, 64)
        assert sorted(64 - r.n_tokens for r in own) == sorted(left)


def test_a_row_repeated_over_and_over_is_spread(spark):
    rows = spark.range(3000).selectExpr("cast(null as long) doc_id", "cast(null as string) text").unionByName(spark.range(3000).selectExpr("id doc_id", "concat('t', id) text"))
    shards = packing.by_hash(rows, 4_000)
    many = {r.shard: r["count"] for r in shards.where("doc_id is null").groupBy("shard").count().collect()}
    assert sum(many.values()) == 3000 and len(many) > 20 and max(many.values()) < 2 * 3000 / len(many)
    assert shards.count() == 6000 and shards.where("doc_id is not null").select("doc_id").distinct().count() == 3000
