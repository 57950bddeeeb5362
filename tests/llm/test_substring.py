import hashlib
import random
import re

import pytest

from arrivalcast.llm import substring


def brute(docs, size):
    words = [(i, re.findall(r"[^\x20\x09-\x0D]+", t or "")) for i, t in docs]
    least = {}
    for i, w in words:
        for p in range(len(w) - size + 1):
            k = tuple(w[p : p + size])
            if i is not None:
                least[k] = min(least.get(k, i), i)
    out = []
    for i, w in words:
        gone = set()
        if i is not None:
            for p in range(len(w) - size + 1):
                if least[tuple(w[p : p + size])] < i:
                    gone |= set(range(p, p + size))
        out.append((str(i), len(w), len(gone), hashlib.sha256(" ".join(x for k, x in enumerate(w) if k not in gone).encode()).hexdigest()))
    return sorted(out)


def test_cover():
    assert {(a - b) % substring.PERIOD for a in substring.COVER for b in substring.COVER} == set(range(substring.PERIOD))


@pytest.mark.parametrize("seed", [1, 2])
def test_matches_brute_force(spark, seed):
    rng = random.Random(seed)
    passages = [[f"p{rng.randrange(40)}" for _ in range(rng.choice([49, 50, 51, 80, 130]))] for _ in range(5)]
    docs = [(None, " ".join(passages[0])), (3, None), (4, ""), (4, " ".join(passages[1])), (4, "q " * 60), (10_000, "q " * 30_000)]
    for i in range(60):
        w = []
        for _ in range(rng.randrange(4)):
            w += [f"u{rng.randrange(9)}" for _ in range(rng.randrange(40))]
            p = rng.choice(passages)
            w += p[rng.randrange(5) :] if rng.random() < 0.4 else p
        docs.append((rng.randrange(1000), rng.choice([" ", "\n\t", "\x0c"]).join(w)))
    rows = spark.createDataFrame([(*d, 1) for d in docs], "doc_id long, text string, h int").repartition(7)
    assert sorted((str(r.doc_id), r.n_words, r.n_removed, r.kept_sha256) for r in substring.repeats_digest(rows).collect()) == brute(docs, 50)


def test_empty(spark):
    assert substring.repeats_digest(spark.createDataFrame([], "doc_id long, text string")).count() == 0
