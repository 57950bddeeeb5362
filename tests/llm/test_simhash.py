import random
import re

import xxhash

from arrivalcast.llm import simhash, words


def brute(docs, size=3):
    """doc_id -> (fingerprint, component) by the plain definition."""
    prints = {}
    for i, t in docs:
        low = "".join(chr(ord(c) + 32) if "A" <= c <= "Z" else c for c in t or "")
        w = re.findall(r"[^\x20\x09-\x0D]+", low)
        sh = [" ".join(w[k : k + size]) for k in range(len(w) - size + 1)] if len(w) >= size else [" ".join(w)] if w else []
        h = [xxhash.xxh64_intdigest(s.encode(), 42) for s in sh]
        prints[i] = sum(1 << b for b in range(64) if sum(x >> b & 1 for x in h) * 2 > len(h))
    parent = {i: i for i in prints}

    def find(i):
        while parent[i] != i:
            i = parent[i]
        return i

    for a in prints:
        for b in prints:
            if a < b and (prints[a] ^ prints[b]).bit_count() <= 2:
                x, y = sorted((find(a), find(b)))
                parent[y] = x
    return {i: (f"{prints[i]:016x}", find(i)) for i in prints}


def test_matches_brute_force(spark):
    rng = random.Random(3)
    words = [f"w{i}" for i in range(50)] + ["É", "ſ", "x\x1cy", "Aa"]
    docs = []
    for i in range(120):
        n = rng.choice([0, 1, 2, 3, 4, 40, 300, 600])
        base = rng.choices(words, k=n)
        for j in range(rng.choice([1, 1, 3])):
            own = list(base)
            if own and j:
                own[rng.randrange(len(own))] = rng.choice(words)
            docs.append((len(docs) * 7, rng.choice([" ", "\n", "\t \x0b"]).join(own)))
    docs += [(100_000, None), (100_001, "")]
    rows = spark.createDataFrame([(i, t, "en") for i, t in docs], "doc_id long, text string, component_id string")
    got = {r.doc_id: (r.fingerprint, r.component_id) for r in simhash.simhash_groups(rows).collect()}
    assert got == brute(docs)


def test_covering_masks_cover_every_pair_of_positions():
    for radius in (1, 2, 3):
        masks = simhash.covering_masks(radius)
        assert len(masks) == 2 ** (radius + 1) - 1
        for a in range(64):
            for b in range(a, 64):
                assert any(not m >> a & 1 and (radius == 1 or not m >> b & 1) for m in masks)


def test_edge_cases(spark):
    schema = "doc_id long, text string"
    assert simhash.simhash_groups(spark.createDataFrame([], schema)).count() == 0
    rows = [(5, "a b c d"), (5, "a b c d"), (None, "a b c d"), (3, None), (9, "x " * 50_000)]
    got = sorted((str(r.doc_id), r.component_id) for r in simhash.simhash_groups(spark.createDataFrame(rows, schema)).collect())
    assert len(got) == 5 and ("None", 5) in got and ("3", 3) in got
    assert simhash.keep_one(spark.createDataFrame([], schema)).count() == 0


def test_near_copies_go_and_others_stay(spark):
    rng = random.Random(1)
    rows, i = [], 0
    for n in (20, 40, 150, 400, 1500):
        for _ in range(8):
            base = [f"t{rng.randrange(5000)}" for _ in range(n)]
            rows.append((i, " ".join(base), "base"))
            for _ in range(2):
                i += 1
                own = list(base)
                for k in rng.sample(range(n), n // 100) if n > 100 else [n - 1]:
                    own[k] = "changed"
                rows.append((i, " ".join(own), "copy"))
            i += 1
    docs = spark.createDataFrame(rows, "doc_id long, text string, lang string")
    kept = {r.doc_id: r.lang for r in simhash.keep_one(docs).collect()}
    assert sum(k == "base" for k in kept.values()) == 40
    assert sum(k == "copy" for k in kept.values()) <= 2


def test_buckets_are_worked_off_whole(spark):
    """Five leaders are unlike all others of one bucket; the alike pair behind them, and one whose first link fails, are found."""
    unlike = [" ".join(f"u{k}w{j}" for j in range(54)) for k in range(5)]
    base = [f"b{j}" for j in range(104)]  # 100 shingles
    first = [*base[:88], *(f"x{j}" for j in range(16))]  # 84 shared: below 0.8 to base, near enough to be close in bits
    other = [*base[:103], "y"]
    texts = [*unlike, " ".join(first), " ".join(base), " ".join(other)]
    docs = spark.createDataFrame(list(enumerate(texts)), "doc_id long, text string")
    rows = [(1, k, len(set(simhash.shingle_hashes(t.encode(), 5)))) for k, t in enumerate(texts)]
    rest = simhash.saved(spark.createDataFrame(rows, "key long, node long, n int"), "keys")
    bodies = docs.mapInArrow(words.compressed, "doc_id long, body binary").toDF("node", "body")
    found = {(r.src, r.dst) for r in simhash.bucket_links(rest, bodies, 5, 0.8).collect()}
    assert found == {(7, 6)}


def test_member_linked_to_a_leader_still_meets_what_the_leader_rejects(spark):
    """A-B and B-C are alike, A-C are not: a bucket gives one component."""
    base = [f"b{j}" for j in range(104)]
    a, b, c = [*base], [*base[:93], *(f"x{j}" for j in range(11))], [*(f"z{j}" for j in range(10)), *base[10:93], *(f"x{j}" for j in range(11))]
    sets = [set(simhash.shingle_hashes(" ".join(t).encode(), 5)) for t in (a, b, c)]
    sim = lambda x, y: len(x & y) / len(x | y)
    assert sim(sets[0], sets[1]) >= 0.8 and sim(sets[1], sets[2]) >= 0.8 and sim(sets[0], sets[2]) < 0.8
    docs = spark.createDataFrame([(k, " ".join(t)) for k, t in enumerate((a, b, c))], "doc_id long, text string")
    rest = simhash.saved(spark.createDataFrame([(1, k, len(s)) for k, s in enumerate(sets)], "key long, node long, n int"), "keys")
    bodies = docs.mapInArrow(words.compressed, "doc_id long, body binary").toDF("node", "body")
    found = simhash.bucket_links(rest, bodies, 5, 0.8)
    assert {tuple(sorted((r.src, r.dst))) for r in found.collect()} == {(0, 1), (1, 2)}


def test_copies_that_repeat_a_line_differently_are_found(spark):
    rng = random.Random(5)
    base = [f"v{rng.randrange(10_000)}" for _ in range(120)]
    line = "one line that comes again and again".split()
    docs = spark.createDataFrame([(1, " ".join(base)), (2, " ".join([*base, *line * 60]))], "doc_id long, text string")
    prints = {r.doc_id: r.fp & (1 << 64) - 1 for r in simhash.fingerprints(docs, 5).collect()}
    assert (prints[1] ^ prints[2]).bit_count() > 16
    groups = {r.doc_id: r.component_id for r in simhash.near_duplicates(docs).collect()}
    assert groups == {1: 1, 2: 1}


def test_texts_of_one_fingerprint_meet_each_other(spark):
    """A repeated line rules the fingerprint; copies that aren't alike to the smallest id are still found, ids may repeat."""
    line = "one line that comes again and again".split()
    text = lambda tail: " ".join([*line * 60, *tail])
    t1, t2 = [f"p{j}" for j in range(40)], [f"q{j}" for j in range(40)]
    rows = [(1, text(t1)), (5, text(t2)), (6, text(t2)), (7, text([*t2[:-1], "end"])), (6, text(t2)), (9, "other text"), (9, "x y z")]
    docs = spark.createDataFrame(rows, "doc_id long, text string")
    assert len({r.fp for r in simhash.fingerprints(docs.where("doc_id < 8"), 5).collect()}) == 1
    groups = sorted((r.doc_id, r.component_id) for r in simhash.near_duplicates(docs).collect())
    assert groups == [(1, 1), (5, 5), (6, 5), (6, 5), (7, 5), (9, 9), (9, 9)]


def test_links_come_out_of_the_covering_buckets(spark):
    """All pairs within the radius are linked; without one table those that only it proposes are lost."""
    rng = random.Random(21)
    signed = lambda x: x - (1 << 64) if x >> 63 else x
    prints = set()
    for _ in range(400):
        x = rng.getrandbits(64)
        prints |= {x, x ^ (1 << rng.randrange(64)) ^ (1 << rng.randrange(64)), x ^ (1 << rng.randrange(64))}
    rows = spark.createDataFrame([(signed(x),) for x in prints], "fp long")
    masks = simhash.covering_masks(2)
    unsigned = lambda x: x & ((1 << 64) - 1)
    read = lambda m: {frozenset((unsigned(r.src), unsigned(r.dst))) for r in simhash.links(rows, 2, m).collect()}
    whole = read(masks)
    near = {frozenset((a, b)) for a in prints for b in prints if a < b and (a ^ b).bit_count() <= 2}
    assert whole <= near
    root = {x: x for x in prints}

    def find(x):
        while root[x] != x:
            x = root[x]
        return x

    for a, b in map(tuple, whole):
        root[find(a)] = find(b)
    assert all(find(a) == find(b) for a, b in map(tuple, near))
    for k in range(len(masks)):
        left = masks[:k] + masks[k + 1 :]
        lost = {p for p in near if not any((a & m) == (b & m) for a, b in [tuple(p)] for m in left)}
        assert lost and not lost & read(left)
    assert all((a & masks[0]) == (b & masks[0]) for a, b in map(tuple, read(masks[:1])))


def test_recall_of_near_copies_by_band_of_similarity(spark):
    """Every pair from 0.8 up is in one component, band by band; pairs below 0.8 that no chain joins are not."""
    rng = random.Random(22)
    docs, pairs = [], []
    for k in range(160):
        n = rng.choice([60, 120, 300, 900])
        base = [f"v{rng.randrange(20_000)}" for _ in range(n)]
        own = list(base)
        for at in rng.sample(range(n), max(1, int(n * rng.uniform(0.002, 0.03)))):
            own[at] = f"z{rng.randrange(20_000)}"
        cut = lambda w: {tuple(w[i : i + 5]) for i in range(len(w) - 4)}
        a, b = cut(base), cut(own)
        pairs.append((2 * k, 2 * k + 1, len(a & b) / len(a | b)))
        docs += [(2 * k, " ".join(base)), (2 * k + 1, " ".join(own))]
    found = {r.doc_id: r.component_id for r in simhash.near_duplicates(spark.createDataFrame(docs, "doc_id long, text string")).collect()}
    bands = [(0.8, 0.825), (0.825, 0.85), (0.85, 0.9), (0.9, 1.01)]
    for low, high in bands:
        own = [(a, b) for a, b, s in pairs if low <= s < high]
        assert own and all(found[a] == found[b] for a, b in own), (low, len(own))
    assert not any(found[a] == found[b] for a, b, s in pairs if s < 0.8)


def test_texts_dealt_by_rarest_shingles_meet_all_alike_ones(spark):
    """Texts around one common passage: every alike pair shares a key, and far fewer pairs than all do."""
    import random
    from itertools import combinations

    import zstandard

    rng = random.Random(5)
    passage = [f"p{i}" for i in range(60)]
    texts = ["", " "]
    for i in range(40):
        own = [f"w{rng.randrange(9999)}" for _ in range(rng.choice((3, 8, 14, 30)))]
        texts.append(" ".join(passage + own))
        if i % 5 == 0:
            texts.append(" ".join(passage[rng.randrange(4) :] + own + [f"x{i}"] * rng.randrange(3)))
    bodies = spark.createDataFrame([(i, zstandard.ZstdCompressor().compress(t.encode())) for i, t in enumerate(texts)], "node long, body binary")
    sets = [frozenset(simhash.shingle_hashes(t.encode(), 5)) for t in texts]
    alike = {(i, j) for i, j in combinations(range(len(texts)), 2) if len(sets[i] & sets[j]) >= 0.8 * len(sets[i] | sets[j])}
    for common in (100_000, 1):  # any order keeps all
        met, held = set(), {}
        for r in simhash.prefixes(bodies.select("node"), bodies, 5, 0.8, common).collect():
            assert r.n == len(sets[r.node])
            held.setdefault(r.key, []).append(r)
        for rows in held.values():
            met |= {tuple(sorted((x.node, y.node))) for x, y in combinations(rows, 2) if x.side == 0 or x.side != y.side if min(x.left, y.left) >= 0.8 / 1.8 * (x.n + y.n) - 1e-6}
        assert alike <= met
        if common > 1:
            assert len(met) < 0.7 * len(texts) * (len(texts) - 1) / 2
    rest = simhash.saved(spark.createDataFrame([(1, i, len(s)) for i, s in enumerate(sets[:9])], "key long, node long, n int"), "keys")
    found = simhash.bucket_links(rest, bodies, 5, 0.8, plain=1)
    assert {(min(r), max(r)) for r in found.collect()} <= alike
    roots = {r.node: r.root for r in simhash.connected_components(found).collect()}
    assert all(roots[i] == roots[j] for i, j in alike if j < 9)


def test_group_of_unlike_near_copies_is_not_compared_pair_by_pair(spark, monkeypatch):
    """Texts three edits from one base are unlike each other: few reach a comparison, the alike ones among them are linked, each link is followed once."""
    from itertools import combinations

    import zstandard

    rng = random.Random(8)
    base = [f"b{j}" for j in range(150)]
    edited = lambda words, many: [f"e{rng.randrange(10**9)}" if j in at else w for at in [set(rng.sample(range(5, 145), many))] for j, w in enumerate(words)]
    texts = [edited(base, 3) for _ in range(150)]
    texts += [edited(t, 1) for t in texts[::10]]
    sets = [frozenset(simhash.shingle_hashes(" ".join(t).encode(), 5)) for t in texts]
    alike = {(i, j) for i, j in combinations(range(len(texts)), 2) if len(sets[i] & sets[j]) >= 0.8 * len(sets[i] | sets[j])}
    assert 15 <= len(alike) < 500
    bodies = spark.createDataFrame([(i, zstandard.ZstdCompressor().compress(" ".join(t).encode())) for i, t in enumerate(texts)], "node long, body binary")
    rest = simhash.saved(spark.createDataFrame([(1, i, len(s)) for i, s in enumerate(sets)], "key long, node long, n int"), "keys")
    compare, connect, compared, followed = simhash.similarities, simhash.connected_components, [], []
    monkeypatch.setattr(simhash, "similarities", lambda pairs, *a: (compared.append(pairs.count()), compare(pairs, *a))[1])
    monkeypatch.setattr(simhash, "connected_components", lambda edges, *a: (followed.append(edges.count()), connect(edges, *a))[1])
    found = simhash.bucket_links(rest, bodies, 5, 0.8)
    links = {(min(r), max(r)) for r in found.collect()}
    assert links <= alike
    roots = {r.node: r.root for r in connect(found).collect()}
    assert all(roots[i] == roots[j] for i, j in alike)
    assert sum(compared) < 1500  # of 13,530 pairs; the first three leaders meet all others
    assert sum(followed) == len(links)


def test_labels_after_further_links_equal_those_of_all_links(spark):
    rng = random.Random(9)
    rounds = [[(rng.randrange(80), rng.randrange(80)) for _ in range(12)] for _ in range(4)] + [[]]
    frame = lambda rows: spark.createDataFrame(rows, "src long, dst long")
    labels, all_links = None, []
    for links in rounds:
        all_links += links
        labels = simhash.relabelled(labels, frame(links))
        whole = {r.node: r.root for r in simhash.connected_components(frame(all_links)).collect()}
        assert {r.node: r.label for r in labels.collect()} == whole
        assert labels.count() == len(whole)
