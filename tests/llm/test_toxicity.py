import random
import zlib

import pytest

from arrivalcast.llm import toxicity


@pytest.fixture(scope="module")
def corpus(spark):
    rng = random.Random(9)
    parts = ["ta", "ren", "so", "mil", "der", "on", "es", "ing"]
    docs, labels = [], []
    for i in range(900):
        words = ["".join(rng.choice(parts) for _ in range(rng.randint(1, 4))) for _ in range(40)]
        bad = i % 6 == 0
        if bad:
            for _ in range(rng.randint(1, 3)):
                words.insert(rng.randrange(40), rng.choice(["idiot", "scum", "kreblax" + rng.choice(parts)]))
        docs.append((i, " ".join(words), "en"))
        labels.append((i, 1 - bad, int(bad)))
    return spark.createDataFrame(docs, "doc_id long, text string, predicted string"), spark.createDataFrame(labels, "doc_id long, quality int, toxic int")


def test_held_out_accuracy_and_disguises(spark, corpus):
    docs, labels = corpus
    hidden = [(10_000 + k, t) for k, t in enumerate(["ta ren 1d10t so mil", "es ing scuuuum der", "on i d i o t es", "ta $cum!!! on", "KR3BL4XTA so", "so i.d.i.o.t on"])]
    clean = [(20_000 + k, t) for k, t in enumerate(["ta*** ren$$$ so### mil!!", "", "t4ren so", "a b c d e"])] + [(20_009, None)]
    more = spark.createDataFrame([(i, t, "en") for i, t in hidden + clean], "doc_id long, text string, predicted string")
    rows = {r.doc_id: r for r in toxicity.score(docs.unionByName(more), labels).collect()}
    assert all(r.held_out == (zlib.crc32(str(i).encode()) % 5 == 0) and 0 <= r.score <= 1 and r.predicted == (r.score >= 0.5) for i, r in rows.items())
    kept = [(rows[i].predicted, int(i % 6 == 0)) for i in range(900) if rows[i].held_out]
    assert sum(a == b for a, b in kept) >= 0.97 * len(kept)
    assert [i for i, _ in hidden if not rows[i].predicted] == []
    assert [i for i, _ in clean if rows[i].predicted] == []


def test_viterbi_finds_the_best_reading(corpus):
    lp = toxicity.language_model(corpus[0]).reshape(-1).tolist()
    size = toxicity.SIZE

    def brute(token):
        readings = [("", 0.0)]
        for ch in token:
            choices = [(ch, 0.0)] if ch.isalpha() else [(c, __import__("math").log(0.9 / len(toxicity.LEET[ch]))) for c in toxicity.LEET[ch]]
            readings = [(r + c, s + p) for r, s in readings for c, p in choices]
        best = None
        for r, s in readings:
            a = b = 0
            for c in [*map(toxicity.symbol, r), 0]:
                s += lp[((0 if b == 0 else a) * size + b) * size + c]
                a, b = b, c
            best = max(best or (s, r), (s, r))
        return best[1]

    for token in ("1d10t", "m1l", "d3r", "|1r3n", "50n1n9", "kr3bl4x"):
        assert toxicity.restore(token, lp)[0] == brute(token)


def test_edge_cases(spark, corpus):
    docs, labels = corpus
    assert toxicity.score(docs.limit(0), labels).count() == 0
    rows = spark.createDataFrame([(None, "x"), (1, "y"), (1, "y"), (2, "z " * 60_000)], "doc_id long, text string")
    assert [r.score for r in toxicity.score(rows, labels.limit(0)).collect()] == [0.0] * 4
    odd = spark.createDataFrame([(1, None), (None, 1), (1, 1), (1, 0), (2, 7)], "doc_id long, toxic int")
    assert toxicity.score(rows, odd).count() == 4


def test_gapped_spellings_with_punctuation():
    for text in ("s c u m.", "s c u m!", "so 's c u m on", '"s c u m"', "s. c. u. m.", "s, c, u, m", "you,s.c.u.m", "y o u   s c u m", "y o u  s c u m", "s c u m! y o u", "s   c   u   m", "s\nc\nu\nm", "s c.u m", "so s c u m,are", "_s_c_u_m_", "S C U M"):
        assert "scum" in toxicity.tokens(text)[1], text
    assert "$cum" in toxicity.tokens("$ c u m")[1]
    assert toxicity.tokens("y o u   i d i o t")[1] == {"you", "idiot"}
    assert toxicity.tokens("a plain text, with a comma - and a dash.")[1] == set()


def test_gapped_words_with_punctuation_score_as_toxic(spark, corpus):
    docs, labels = corpus
    hidden = ["ta ren s c u m. so", "es i d i o t! der", 'on "s c u m" es', "so i. d. i. o. t. on", "you,i.d.i.o.t on", "y o u   s c u m"]
    more = spark.createDataFrame([(10_000 + k, t, "en") for k, t in enumerate(hidden)], "doc_id long, text string, predicted string")
    rows = toxicity.score(docs.unionByName(more), labels).where("doc_id >= 10000").collect()
    assert len(rows) == 6 and all(r.predicted for r in rows)


def test_no_reading_is_cut():
    """The best reading may go through the unlikeliest of 26 letters."""
    size, z, b = toxicity.SIZE, toxicity.symbol("z"), toxicity.symbol("b")
    lp = [-1.0] * size**3
    lp[z] = -5.0
    for y in range(1, size):
        lp[y * size + b] = 0.0 if y == z else -50.0
    assert toxicity.restore("*b", lp)[0] == "zb"


def test_gaps_are_decoded_in_the_lattice(spark, corpus):
    """Gaps inside words, spelled words side by side, doubled letters, look-alikes beside gaps."""
    docs, labels = corpus
    hidden = ["ta ren id iot so", "on y o u i d i o t es", "so i. d. i. o. t. on", "ing 1d iot der", "ta iddiot so", "mil sccumm on", "ren idi_ot so", "es sc.um on", "ta s-c-u-m ren", "der i*d*i*o*t so", "so i d i 0 t on"]
    more = spark.createDataFrame([(10_000 + k, t, "en") for k, t in enumerate(hidden)], "doc_id long, text string, predicted string")
    rows = {r.doc_id: r.predicted for r in toxicity.score(docs.unionByName(more), labels).where("doc_id >= 10000").collect()}
    assert [hidden[k - 10_000] for k, p in rows.items() if not p] == []


def test_list_viterbi_matches_all_segmentations(corpus):
    lp = toxicity.language_model(corpus[0])
    flat = lp.reshape(-1).tolist()
    size = toxicity.SIZE

    def value(text):
        a = b = 0
        total = 0.0
        for c in [*map(toxicity.symbol, text), 0]:
            total += flat[((0 if b == 0 else a) * size + b) * size + c]
            a, b = b, c
        return total

    for letters in ("soidiot", "scumder", "tarenmil", "kreblaxing"):
        every = []
        for mask in range(2 ** (len(letters) - 1)):
            every.append("".join((" " if k and mask >> (k - 1) & 1 else "") + c for k, c in enumerate(letters)))
        want = sorted(every, key=lambda t: -value(t))[:8]  # breaks and joins cost the same here
        got = toxicity.restore(" ".join(letters), flat, 8, 0.5, 8)
        assert [round(value(t), 4) for t in got] == [round(value(t), 4) for t in want]


def test_loose_gaps_are_those_that_the_search_would_close(corpus):
    import itertools

    lp = toxicity.language_model(corpus[0])
    flat = lp.reshape(-1).tolist()
    words = ["id", "iot", "sc", "um", "so", "mil", "der", "ta", "ren", "on", "ing", "kreb", "laxta"]
    for a, b in itertools.product(words, words):
        flagged = toxicity.loose_spans([f"{a} {b}"], lp)[0]
        best = toxicity.restore(f"{a} {b}", flat, 1, toxicity.SPURIOUS)[0]
        assert (flagged == [f"{a} {b}"]) == (best == a + b)
    assert toxicity.loose_spans(["", "so id iot on", "x"], lp) == [[], ["id iot"], []]


def test_very_long_tokens_and_runs_take_linear_time(corpus):
    import time

    lp = toxicity.language_model(corpus[0])
    flat, start = lp.reshape(-1).tolist(), time.time()
    for text in ("a1b2" * 50_000, "a " * 50_000, "i*" * 3_000, "ab ba " * 30_000):
        for span in toxicity.spans([text], lp)[0]:
            toxicity.readings(span, flat)
    assert time.time() - start < 120
