import math
import random
import re

from arrivalcast.llm import decontam


def brute(docs, items, size=5, least=0.8):
    """Best similarity of each document and item over all windows of the item's length, without fingerprints."""
    cut = lambda t: re.findall(r"[^\x20\x09-\x0D]+", (t or "").lower())
    runs = lambda w: [tuple(w[i : i + size]) for i in range(len(w) - size + 1)] if len(w) >= size else [tuple(w)]
    bench = {i: cut(t) for i, t in items if cut(t)}
    df = {}
    for w in bench.values():
        for s in set(runs(w)):
            df[s] = df.get(s, 0) + 1
    value = lambda s: math.log(1 + len(bench) / df.get(s, 1))
    out = {}
    for d, t in docs:
        words = cut(t)
        for i, w in bench.items():
            b = runs(w)
            for start in range(max(1, len(words) - len(w) + 1)) if words else ():
                a = runs(words[start : start + len(w)])
                if set(a) & set(b):
                    u = set(a) | set(b)
                    sim = sum(value(s) * min(a.count(s), b.count(s)) for s in u) / sum(value(s) * max(a.count(s), b.count(s)) for s in u)
                    if sim >= least - 1e-9 and sim > out.get((d, i), 0):
                        out[d, i] = sim
    return out


def test_finds_planted_items_and_nothing_else(spark):
    rng = random.Random(6)
    word = lambda: f"w{rng.randrange(300)}"
    items = [(k, " ".join(word() for _ in range(rng.choice([3, 12, 30, 30, 45])))) for k in range(30)]
    items += [(100, items[5][1]), (101, None), (102, " ")]
    docs, planted = [], set()
    for d in range(250):
        w = [word() for _ in range(rng.randrange(120))]
        if d % 3 == 0:
            k = rng.randrange(30)
            own = items[k][1].split()
            if len(own) >= 30 and d % 2:
                own[rng.randrange(len(own))] = "other"
            w[len(w) // 2 : len(w) // 2] = [x.upper() for x in own]
            planted.add((d, k))
        docs.append((d, "\n ".join(w)))
    docs += [(None, items[0][1]), (900, None), (901, ""), (902, "pad " * 30_000 + items[2][1]), (902, "pad " * 30_000 + items[2][1])]
    a = spark.createDataFrame([(*d, 0) for d in docs], "doc_id long, text string, len int")
    b = spark.createDataFrame([(*i, 0) for i in items], "item_id long, text string, len int")
    rows = decontam.leaks(a, b).collect()
    got = {(r.doc_id, r.item_id): r.similarity for r in rows}
    want = brute([d for d in docs if d[0] is not None and d[0] < 900], items)
    assert len(got) == len(rows) and (902, 2) in got
    small = {k: v for k, v in got.items() if k[0] < 900}
    assert set(small) <= set(want) and all(abs(v - want[k]) < 1e-9 for k, v in small.items())
    assert len(small) >= 0.97 * len(want)
    assert {d for d, _ in want} == {d for d, _ in small}
    kept = {r.doc_id for r in decontam.clean(a, b).collect()}
    assert kept == {d for d, _ in docs} - {d for d, _ in got}
    assert decontam.leaks(a.limit(0), b).count() == 0 and decontam.leaks(a, b.limit(0)).count() == 0


def test_blocks_guarantee_the_radius(spark):
    rng = random.Random(7)
    pairs = []
    for _ in range(300):
        x = rng.getrandbits(64)
        y = x
        for b in rng.sample(range(64), rng.randrange(16)):
            y ^= 1 << b
        pairs.append(tuple(v - (1 << 64) if v >> 63 else v for v in (x, y)))
    from pyspark.sql import functions as F

    rows = spark.createDataFrame(pairs, "x long, y long").select(decontam.blocks_of(F.col("x")).alias("a"), decontam.blocks_of(F.col("y")).alias("b")).collect()
    assert all(any(p == q for p, q in zip(r.a, r.b)) for r in rows)


def test_every_start_counts(spark):
    """Words put in or left out at one place lay the best window between the places where shingles coincide; far less alike ones too."""
    rng = random.Random(23)
    word = lambda: f"q{rng.randrange(400)}"
    items = [(k, " ".join(word() for _ in range(rng.choice([30, 30, 40, 55])))) for k in range(40)]
    items += [(50 + k, " ".join([*items[k][1].split()[:20], *[word() for _ in range(10)]])) for k in range(10)]  # items that share half their shingles
    items += [(70, "one two three four five six " * 6)]  # repeated shingles
    docs = []
    for d in range(400):
        own = items[rng.randrange(len(items))][1].split()
        for _ in range(rng.choice([0, 1, 1, 2])):
            at = rng.randrange(len(own))
            if rng.random() < 0.6:
                own[at:at] = [word() for _ in range(rng.choice([1, 2, 3]))]
            else:
                del own[at : at + rng.choice([1, 2])]
        pad = [word() for _ in range(rng.randrange(40))]
        docs.append((d, " ".join([*pad, *own, *[word() for _ in range(rng.randrange(40))]])))
    docs += [(900, items[3][1] + " " + items[3][1]), (901, " ".join(items[4][1].split()[:-2])), (902, "x " + "one two three four five six " * 5 + "one two")]
    a, b = spark.createDataFrame(docs, "doc_id long, text string"), spark.createDataFrame(items, "item_id long, text string")
    want = brute(docs, items)
    exact = {(r.doc_id, r.item_id): r.similarity for r in decontam.leaks(a, b, radius=63).collect()}
    assert set(exact) == set(want) and len(want) > 150
    assert all(abs(exact[k] - want[k]) < 1e-9 for k in want)
    got = {(r.doc_id, r.item_id): r.similarity for r in decontam.leaks(a, b).collect()}
    missed = [k for k in want if k not in got or got[k] < want[k] - 1e-9]
    assert len(missed) <= 0.01 * len(want), (len(missed), len(want))  # windows beyond the radius
