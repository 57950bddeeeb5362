"""The pipeline against a plain version of each stage on a small fixture."""

import hashlib
import math
import random
import re

import numpy as np
import pytest

import corpus_pipeline
from arrivalcast.llm import mixing, packing, toxicity

from test_decontam import brute
from test_mixing import reshared


@pytest.fixture(scope="module")
def tables(spark, tmp_path_factory):
    rng = random.Random(12)
    folder = tmp_path_factory.mktemp("tables")
    word = lambda: "".join(rng.choice(["ta", "ren", "so", "mil", "der", "on"]) for _ in range(rng.randint(2, 4)))
    items = [(k, " ".join(word() for _ in range(30))) for k in range(5)]
    docs, labels, truth = [], [], {}
    for i in range(500):
        w, what = [word() for _ in range(rng.randint(40, 200))], "clean"
        if i % 7 == 0:
            w[len(w) // 2 : len(w) // 2] = ["idiot", "scum"]
            what = "toxic"
        elif i % 11 == 0:
            w[5:5] = items[i % 5][1].split()
            what = "leak"
        elif i % 13 == 0:
            what = "base"
        docs.append((i, " ".join(w)))
        truth[i] = what
        labels.append((i, 1, int(what == "toxic")))
        if what == "base":
            docs.append((1000 + i, " ".join([*w[:-1], "end"])))
            docs.append((2000 + i, " ".join(w)))
            truth[1000 + i] = truth[2000 + i] = "copy"
    rows = [(i, t, "en", f"s{i % 3}", len(t)) for i, t in docs]
    for name, data, schema in (("documents", rows, "doc_id long, text string, lang string, source string, n_chars long"), ("labels", labels, "doc_id long, quality int, toxic int"), ("benchmark", items, "item_id long, text string")):
        spark.createDataFrame(data, schema).coalesce(1).write.parquet(f"file://{folder}/{name}.parquet")
    return f"file://{folder}", truth


def test_stages(spark, tables):
    sf_dir, truth = tables
    docs, seen = spark.read.parquet(f"{sf_dir}/documents.parquet"), {}
    before = docs.columns
    for name, stage in corpus_pipeline.STAGES[:-1]:
        docs = corpus_pipeline.saved(stage(spark, docs, sf_dir), name)
        assert docs.columns == before
        seen[name] = {r.doc_id for r in docs.select("doc_id").collect()}
    left = set(truth)
    for name, gone in (("toxicity", "toxic"), ("simhash_near_dedup", "copy"), ("benchmark_decontamination", "leak")):
        left -= {i for i, t in truth.items() if t == gone}
        assert seen[name] == left, name
    last = corpus_pipeline.saved(corpus_pipeline.mix_sources(spark, spark.read.parquet(f"{sf_dir}/documents.parquet").where("doc_id < 1000"), sf_dir), "mix")
    want = {r.doc_id: r.copies for r in mixing.plan(spark.read.parquet(f"{sf_dir}/documents.parquet").where("doc_id < 1000")).collect() if r.copies}
    assert {r.doc_id: r["count"] for r in last.groupBy("doc_id").count().collect()} == want


def test_run_packs_what_the_mix_took(spark, tables):
    sf_dir, _ = tables
    rows = corpus_pipeline.run(spark, sf_dir).collect()
    assert rows and all(len(r.input_ids) == 2 * packing.SEQUENCE for r in rows)
    ends = sum(x.count((packing.END_OF_TEXT).to_bytes(2, "little")) for x in (r.input_ids[: 2 * r.n_tokens] for r in rows))
    assert ends >= len({i for r in rows for i in r.doc_ids}) > 200


def test_screen_agrees_with_scores(spark, tables):
    docs, labels = (spark.read.parquet(f"{tables[0]}/{t}.parquet") for t in ("documents", "labels"))
    kept = {r.doc_id for r in toxicity.screen(docs, labels).collect()}
    assert kept == {r.doc_id for r in toxicity.score(docs, labels).collect() if not r.predicted}


def plain_run(spark, sf_dir):
    """Multiset of (doc_id, part, ids) that the stages should pack, by plain definitions; learned scores are taken from the operator."""
    read = lambda t: spark.read.parquet(f"{sf_dir}/{t}.parquet")
    clean = {r.doc_id for r in toxicity.score(read("documents"), read("labels")).collect() if not r.predicted}
    docs = {r.doc_id: (r.text, r.source) for r in read("documents").collect() if r.doc_id in clean}
    words = lambda t: re.findall(r"[^\x20\x09-\x0D]+", t or "")
    cut = lambda w: {tuple(w[i : i + 5]) for i in range(len(w) - 4)} if len(w) >= 5 else {tuple(w)}
    sets = {i: cut([x.lower() for x in words(t)]) for i, (t, _) in docs.items()}
    root = {i: i for i in docs}

    def find(i):
        while root[i] != i:
            i = root[i]
        return i

    ids = sorted(docs)
    for k, a in enumerate(ids):
        for b in ids[k + 1 :]:
            if len(sets[a] & sets[b]) >= 0.8 * len(sets[a] | sets[b]):
                x, y = sorted((find(a), find(b)))
                root[y] = x
    kept = [i for i in ids if find(i) == i]
    leaks = {d for d, _ in brute([(i, docs[i][0]) for i in kept], [(r.item_id, r.text) for r in read("benchmark").collect()])}
    kept = [i for i in kept if i not in leaks]
    size = {i: len(words(docs[i][0])) for i in kept}
    total = {}
    for i in kept:
        total[docs[i][1]] = total.get(docs[i][1], 0) + size[i]
    target, out = reshared(total), []
    encoding = packing.encoder(packing.VOCABULARY)
    for s in total:
        at = 0
        for i in sorted((i for i in kept if docs[i][1] == s), key=lambda i: hashlib.md5(f"42:{i}".encode()).hexdigest()):
            passes = math.floor(target[s] / total[s])
            copies = passes + (at + size[i] / 2 <= target[s] - passes * total[s])
            at += size[i]
            ids = [*encoding.encode(docs[i][0], disallowed_special=()), packing.END_OF_TEXT]
            out += copies * [(i, k // packing.SEQUENCE, ids[k : k + packing.SEQUENCE]) for k in range(0, len(ids), packing.SEQUENCE)]
    return out


def test_run_equals_the_plain_version(spark, tables):
    sf_dir, _ = tables
    packed = corpus_pipeline.run(spark, sf_dir).collect()
    found = [(i, p, np.frombuffer(r.input_ids, "<u2")[a:b].tolist()) for r in packed for i, p, a, b in zip(r.doc_ids, r.parts, r.cu_seqlens, r.cu_seqlens[1:])]
    assert sorted(found) == sorted(plain_run(spark, sf_dir))


def test_odd_tables(spark, tmp_path):
    """Nulls in every column, empty and long texts, repeated rows, no labels, an empty benchmark; and no documents at all."""
    schema = "doc_id long, text string, lang string, source string, n_chars long, position int"
    long = " ".join(f"k{i}" for i in range(30_000))
    rows = [(None, None, None, None, None, None), (1, "", "en", "a", 0, 1), (2, long, "en", "a", 1, 1), (3, "a b c d e f", None, None, 1, 1), (3, "a b c d e f", None, None, 1, 1), (None, "one two three", "en", "b", 1, 1), (4, " " * 20_000 + "x", "en", "b", 1, 1)]
    for name, own in (("odd", rows), ("none", [])):
        folder = f"file://{tmp_path}/{name}"
        spark.createDataFrame(own, schema).coalesce(1).write.parquet(f"{folder}/documents.parquet")
        spark.createDataFrame([], "doc_id long, quality int, toxic int").coalesce(1).write.parquet(f"{folder}/labels.parquet")
        spark.createDataFrame([], "item_id long, text string").coalesce(1).write.parquet(f"{folder}/benchmark.parquet")
        docs = spark.read.parquet(f"{folder}/documents.parquet")
        for label, stage in corpus_pipeline.STAGES[:3]:
            docs = corpus_pipeline.saved(stage(spark, docs, folder), label)
            assert docs.columns == spark.createDataFrame([], schema).columns
        assert docs.count() == len(own)
        packed = corpus_pipeline.run(spark, folder).collect()
        assert (len(packed) > 0) == bool(own)
