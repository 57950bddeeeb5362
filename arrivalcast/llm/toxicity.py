"""Toxicity scores over deobfuscated text.

Noisy channel: look-alike signs, repeated letters and gaps are read as a lattice of
what each sign may stand for; a gap may be a break between words or nothing. A Viterbi
search under a character trigram model, counted over the whole corpus, restores the
likeliest words. Three kinds of spans are read so: tokens with look-alikes or repeated
signs, runs of single characters, and words beside a gap that the model would rather
not have there. Words and their beginnings, as written and as restored, are then
scored by how exclusively they occur in texts labelled toxic; a logistic model on a
text's three strongest words gives the score.
"""

from __future__ import annotations

import math
import re
from heapq import nlargest
from itertools import chain
from operator import itemgetter

import numpy as np
from pyspark.sql import Column, DataFrame
from pyspark.sql import functions as F

#: What a sign may stand for.
LEET = {"0": "o", "1": "il", "3": "e", "4": "a", "5": "s", "6": "g", "7": "t", "8": "b", "9": "g", "@": "a", "$": "s", "!": "i", "|": "il", "+": "t", "€": "e", "(": "c"}
WILD = "abcdefghijklmnopqrstuvwxyz"
LETTERS = re.compile(r"[^\W\d_]+")
ODD = re.compile(r"[0-9@$!|+*€(]|(.)\1\1")
DOUBLED = re.compile(r"([^\W\d_])\1")
GAPS = re.compile(r"(?<![^\W_])[^\W_](?:[\s.*_-]{1,2}[^\W_]){2,}(?![^\W_])")
RUNS = re.compile(rb"\x01{3,}")
APART = re.compile(r"([\s.*_-]+)")
#: Never part of a word at its edges; of the other signs, a run at an edge is decoration.
EDGES = ".,;:?\"'[]{}<>()*!+|&%#~^=/\\_-"
TRIM = re.compile(r"^([$@€])\1+|([$@€])\2+$")
#: Signs that may stand in a gap, and the share of gaps between words that nobody meant.
SEPARATORS, SPURIOUS = " \t\n\r\x0b\x0c.,*_-", 0.02
TWO_WORDS = re.compile(r"([^\W\d_]{2,})[\s.,*_-]{1,2}([^\W\d_]{2,})")
SIZE = 64
#: Texts by which a feature's share is drawn to the overall share; words of a text that count.
PRIOR, TOP = 10.0, 3


def symbol(ch: str) -> int:
    """Letter -> 1 .. 60 (a to z, the accented ones of Latin-1, any other); all else is a boundary, 0."""
    c = ord(ch)
    if 97 <= c <= 122:
        return c - 96
    if 0xDF <= c <= 0xFF and c != 0xF7:
        return 27 + c - 0xDF
    return 60 if ch.isalpha() else 0


SYMBOLS = np.array([symbol(chr(c)) for c in range(0x250)] + [60], np.int64)


def trigram_counts(docs: DataFrame) -> DataFrame:
    """(code, n): trigrams of letter symbols over all whole texts; before a word's first letter stand two boundaries."""

    def run(batches):
        import pyarrow as pa

        from .words import chunks

        total = np.zeros(SIZE**3, np.int64)
        for batch in chunks(batches, "text", most=400_000):
            text = "\n".join(t for t in batch.column("text").to_pylist() if t).lower()
            points = np.frombuffer(text.encode("utf-32-le", "surrogatepass"), np.uint32)
            s = SYMBOLS[np.minimum(points, 0x250)]
            s = np.concatenate([[0, 0], s, [0]])
            first = np.where(s[1:-1] == 0, 0, s[:-2])
            total += np.bincount((first * SIZE + s[1:-1]) * SIZE + s[2:], minlength=SIZE**3)
        code = np.flatnonzero(total)
        if len(code):
            yield pa.RecordBatch.from_arrays([pa.array(code), pa.array(total[code])], ["code", "n"])

    return docs.select("text").mapInArrow(run, "code long, n long").groupBy("code").agg(F.sum("n").alias("n"))


def language_model(docs: DataFrame, strength: float = 8.0) -> np.ndarray:
    """Log probabilities [first, second, third], each order smoothed by the one below; at most 64**3 counts reach the driver."""
    n3 = np.zeros(SIZE**3)
    found = trigram_counts(docs).toPandas()
    n3[found["code"].to_numpy(np.int64)] = found["n"].to_numpy(np.float64)
    n3 = n3.reshape(SIZE, SIZE, SIZE)
    n2 = n3.sum(0)
    p1 = (n2.sum(0) + 1) / (n2.sum() + SIZE)
    p2 = (n2 + strength * p1) / (n2.sum(1, keepdims=True) + strength)
    return np.log((n3 + strength * p2[None]) / (n3.sum(2, keepdims=True) + strength)).astype(np.float32)


LOOKS = np.array([symbol(LEET.get(chr(c), " ")[0]) if chr(c) in "013457@$!|" else 0 for c in range(0x250)] + [0], np.int64)
SMALL, LOOKS = SYMBOLS.astype(np.uint8), LOOKS.astype(np.uint8)
LEADS = np.array([chr(c) in "!|" for c in range(0x250)] + [False])
APARTS = np.array([chr(c) in SEPARATORS for c in range(0x250)] + [False])


def restore(span: str, lp: list[float], best: int = 3, joined: float = 0.5, paths: int = 1, starred: bool = False) -> list[str]:
    """Likeliest readings of lower-case text, ``best`` of them; ``lp`` is the flattened model, ``joined`` the chance that a gap is none.

    Exact: no state is dropped, and each keeps its ``paths`` likeliest paths. Up to four stars in a row
    each hide a letter, or nothing if ``starred``; more are decoration.
    """
    states: dict[tuple[int, int], list[tuple[float, tuple | None]]] = {(0, 0): [(0.0, None)]}
    skip, part = ("", (), math.log(joined)), (" ", (0,), math.log(1 - joined))
    for m in re.finditer(r"(.)\1*", span, re.S):
        ch, run = m[1], len(m[0])
        rounds = 1
        if ch == "*":
            rounds = min(run, 4)
            options = [(c, (symbol(c),), math.log(1 / len(WILD))) for c in WILD] if run <= 4 else [skip]
            options += [skip] if starred and run <= 4 else []
        elif ch in SEPARATORS:
            options = [skip, part]
        else:
            shares = {ch: 1.0} if ch.isalpha() else dict.fromkeys(LEET[ch], 0.9 / len(LEET[ch])) if ch in LEET else {" ": 1.0}
            copies = {1: 1.0} if run == 1 or " " in shares else {1: 0.2, 2: 0.8} if run == 2 else {1: 0.5, 2: 0.5}
            options = [(c * n, (symbol(c),) * n, math.log(p * q)) for c, p in shares.items() for n, q in copies.items()]
        for _ in range(rounds):
            after: dict[tuple[int, int], list[tuple[float, tuple | None]]] = {}
            for (a, b), held in states.items():
                for piece, symbols, cost in options:
                    x, y = a, b
                    for s in symbols:
                        if s or y:  # one break is as good as two
                            cost += lp[(x * SIZE + y) * SIZE + s]
                        x, y = y if s else 0, s
                    ways = [(score + cost, (path, piece) if piece else path) for score, path in held]
                    if (x, y) not in after:
                        after[x, y] = ways
                    elif paths > 1:
                        after[x, y] += ways
                    elif after[x, y][0][0] < ways[0][0]:
                        after[x, y] = ways
            if paths > 1:
                for key, held in after.items():
                    if len(held) > paths:
                        after[key] = nlargest(paths, held, key=itemgetter(0))
            states = after
    ends = [(score + lp[(a * SIZE + b) * SIZE], path) for (a, b), held in states.items() for score, path in held]
    out = []
    for _, path in nlargest(best, ends, key=itemgetter(0)):
        pieces = []
        while path is not None:
            path, piece = path
            pieces.append(piece)
        out.append("".join(reversed(pieces)))
    return out


def loose_spans(texts: list[str], lp: np.ndarray) -> list[list[str]]:
    """For each lower-case text the words, with what stands between, around gaps that the model would rather not have.

    A gap is one or two separators between letters. For whole words on both sides, that is the
    decision of the Viterbi search itself, since two letters are all that the model remembers; beside a word
    of one letter the likelier of the contexts it may have counts.
    """
    out: list[list[str]] = [[] for _ in texts]
    whole = "\n\n\n".join(texts) + "\n\n\n"
    points = np.minimum(np.frombuffer(whole.encode("utf-32-le", "surrogatepass"), np.uint32), 0x250).astype(np.uint16)
    s = SMALL[points]
    sign = np.flatnonzero(LOOKS[points])  # a look-alike beside a letter is read as one
    if len(sign):
        letter = s > 0
        held = letter[sign + 1] | (sign > 0) & letter[sign - 1] & ~LEADS[points[sign]]
        s[sign[held]] = LOOKS[points[sign[held]]]
    at, flat = np.flatnonzero(s), lp.reshape(-1)
    if len(at) < 2:
        return out
    step = np.diff(at)
    apart = APARTS[points]
    k = np.flatnonzero(((step == 2) | (step == 3)) & apart[at[:-1] + 1] & apart[at[1:] - 1])
    i, j = at[k], at[k + 1]
    wide = lambda x: x.astype(np.int32)
    b, c = wide(s[i]), wide(s[j])
    before, behind = wide(s[i - 1]) * (i > 0), wide(s[j + 1])  # the text ends with blanks
    gain = np.full(len(k), -np.inf)
    lone_b = np.where((before == 0) & (k > 0), wide(s[at[np.maximum(k - 1, 0)]]), before)
    lone_c = np.where((behind == 0) & (k + 2 < len(at)), wide(s[at[np.minimum(k + 2, len(at) - 1)]]), behind)
    for a, own in ((before, None), (lone_b, before == 0)):
        for d, other in ((behind, None), (lone_c, behind == 0)):
            here = slice(None) if own is None and other is None else np.flatnonzero((own if own is not None else True) & (other if other is not None else True))
            x, y, z, w = a[here], b[here], c[here], d[here]
            xy, zw = (x * SIZE + y) * SIZE, z * SIZE + w
            gain[here] = np.maximum(gain[here], flat[xy + z] + flat[y * (SIZE * SIZE) + zw] - flat[xy] - flat[z] - flat[zw])
    flagged = k[gain > math.log((1 - SPURIOUS) / SPURIOUS)]
    if not len(flagged):
        return out
    word = np.concatenate([[0], np.cumsum(step > 1)])
    heads = at[np.concatenate([[0], np.flatnonzero(step > 1) + 1])]
    tails = at[np.concatenate([np.flatnonzero(step > 1), [len(at) - 1]])]
    left = word[flagged]
    new = np.concatenate([[0], np.flatnonzero(np.diff(left) > 1) + 1])
    last = np.concatenate([new[1:] - 1, [len(left) - 1]])
    starts, ends = heads[left[new]], tails[left[last] + 1] + 1
    owner = np.searchsorted(np.cumsum([len(t) + 3 for t in texts]), starts, "right")
    for t, a, z in zip(owner.tolist(), starts.tolist(), ends.tolist()):
        out[t].append(whole[a:z])
    return out


def core(token: str) -> str:
    """A token without decoration at its edges."""
    token = token.strip(EDGES)
    while token and (token[0] in "$@€" or token[-1] in "$@€") and (bare := TRIM.sub("", token).strip(EDGES)) != token:
        token = bare
    return token


def lone(token: str) -> bool:
    """Whether a token is one character but for decoration."""
    return len(token) == 1 or not (token[0].isalnum() and token[-1].isalnum()) and len(core(token)) == 1


def variants(word: str) -> list[str]:
    """The word with each of its doubled letters once or twice, but for the word itself."""
    cuts = [m.start() for m in DOUBLED.finditer(word)]
    if len(cuts) == 1:
        return [word[: cuts[0]] + word[cuts[0] + 1 :]]
    out = [word]
    for at in reversed(cuts[:12]):  # more than six are decoded whatever they give
        out += [w[:at] + w[at + 1 :] for w in out]
    return out[1:]


def readings(span: str, lp: list[float], telling=None, gaps: bool = True) -> set[str]:
    """Words of lower-case text, a token or words around a gap, as written and restored.

    ``telling``: which words matter; doubled letters are only weighed where leaving one out gives such a word.
    Without ``gaps`` only spelled words are read across gaps.
    """
    if m := TWO_WORDS.fullmatch(span):  # flagged already; nothing else to decide but repeated letters
        return {m[1] + m[2], *readings(m[1] + m[2], lp, telling)}
    found = set(LETTERS.findall(span))
    inner = core(span)
    spelled = GAPS.fullmatch(inner)
    apart = spelled or any(c in SEPARATORS and c != "*" for c in inner)
    if spelled:
        found.update(LETTERS.findall("".join(c for c in inner if c not in SEPARATORS)))
    if apart and (gaps or spelled or ODD.search(inner)) and LETTERS.search(inner):
        loose = not spelled and any(c.isspace() for c in inner)
        read = restore(inner, lp, 8, SPURIOUS if loose else 0.5, 8, True)
    elif ODD.search(inner) and LETTERS.search(inner):
        read = restore(inner, lp)
    elif DOUBLED.search(inner) and inner.isalpha() and (telling is None or len(DOUBLED.findall(inner)) > 6 or any(map(telling, variants(inner)))):
        read = restore(inner, lp)
    else:
        return found
    for text in read:
        found.update(LETTERS.findall(text))
    return found


def features(word: str) -> list[str]:
    """The word and its first four to six letters."""
    return [word + "$", *(word[:k] + "*" for k in (4, 5, 6) if len(word) >= k)]


def spellings(chars: list[str], gaps: list[int]) -> set[str]:
    """Words of three or more letters spelled by ``chars``; ``gaps[i]`` signs stand before char i (the first isn't used).

    Gaps of more than two signs part words, unless all are as wide; read apart at every gap wider than the smallest too.
    """
    least, found = min(gaps[1:], default=1), set()
    for most in {least, max(least, 2)}:
        word = chars[0]
        for c, gap in zip(chars[1:], gaps[1:]):
            if gap > most:
                found.add(word)
                word = ""
            word += c
        found.add(word)
    return {w for w in found if len(w) > 2}


def gapped(text: str) -> tuple[list[str], set[str], set[str]]:
    """Tokens of a lower-case text, the words spelled with gaps, and the runs of single characters with one blank between.

    Gapped are three or more tokens in a row of one character but for decoration, and letters
    or digits that one or two blanks, stops, dashes or stars part, be it inside a token.
    """
    listed, spelled, found = text.split(), set(), set()
    for m in GAPS.finditer(text):
        parts = APART.split(m[0])
        spelled |= spellings(parts[::2], [0, *map(len, parts[1::2])])
        found.add(" ".join(parts[::2]))
    runs = list(RUNS.finditer(bytes([len(t) == 1 or not t.isalpha() and lone(t) for t in listed])))
    if runs:
        bare = {k: t if len(t) == 1 else core(t) for run in runs for k, t in enumerate(listed[run.start() : run.end()], run.start())}
        starts = [m.start() for m in re.finditer(r"\S+", text)]
        for run in runs:
            own = range(*run.span())
            places = [starts[k] + listed[k].index(bare[k]) for k in own]
            spelled |= spellings([bare[k] for k in own], [0, *(b - a - 1 for a, b in zip(places, places[1:]))])
            found.add(" ".join(bare[k] for k in own))
    return listed, spelled, found


def tokens(text: str) -> tuple[set[str], set[str]]:
    """Distinct tokens of a text, and the words spelled with gaps."""
    listed, spelled, _ = gapped(text.lower())
    return set(listed), spelled


def spans(texts: list[str | None], lp: np.ndarray) -> list[set[str]]:
    """All that is to be read of each text: its tokens, what is spelled with gaps, words around gaps that nobody meant."""
    low = [(t or "").lower() for t in texts]
    return [set().union(*gapped(t), more) for t, more in zip(low, loose_spans(low, lp))]


class Memory(dict):
    """Token -> what ``make`` gives, in two generations of at most ``most`` tokens: what isn't asked for again is forgotten."""

    def __init__(self, make, most: int = 75_000):
        super().__init__()
        self.make, self.most, self.old = make, most, {}

    def __missing__(self, token):
        if len(self) >= self.most:
            self.old = dict(self)
            self.clear()
        out = self.old.get(token)
        if out is None:
            out = self.make(token)
        self[token] = out
        return out


def held_out() -> Column:
    """Whether a row is kept from training: crc32 of its id as text is a multiple of 5 (a null id counts as empty)."""
    return F.pmod(F.crc32(F.coalesce(F.col("doc_id").cast("string"), F.lit(""))), F.lit(5)) == 0


def training_rows(docs: DataFrame, labels: DataFrame, rows: int) -> DataFrame:
    """(text, toxic) of at most ``rows`` labelled documents outside the held-out fifth, chosen by a hash of their id."""
    known = labels.select(F.col("doc_id").cast("long").alias("doc_id"), F.col("toxic").cast("int").alias("toxic")).where("doc_id is not null and toxic in (0, 1)").where(~held_out())
    known = known.groupBy("doc_id").agg(F.max("toxic").alias("toxic"))
    chosen = known.orderBy(F.xxhash64("doc_id"), "doc_id").limit(rows)
    return docs.select(F.col("doc_id").cast("long").alias("doc_id"), "text").join(F.broadcast(chosen), "doc_id").select("text", "toxic")


def never(word: str) -> bool:
    return False


def _counts(lm):
    def run(batches):
        import pyarrow as pa

        from .words import chunks

        lp = lm.value.reshape(-1).tolist()
        # words are learned as written or with look-alikes; gaps and doubled letters are read only where a known word may hide
        memory = Memory(lambda t: tuple({f for w in readings(t, lp, never, False) for f in features(w)}), 10_000)
        held: dict[str, list[int]] = {}

        def rows():
            return pa.RecordBatch.from_arrays([pa.array(list(held), pa.string()), pa.array([v[0] for v in held.values()], pa.int64()), pa.array([v[1] for v in held.values()], pa.int64())], ["feature", "t", "n"])

        for batch in chunks(batches, "text"):
            for text, toxic in zip(batch.column("text").to_pylist(), batch.column("toxic").to_pylist()):
                plain, spelled = tokens(text or "")
                for f in {f for t in plain | spelled for f in memory[t]}:
                    held.setdefault(f, [0, 0])[1 - toxic] += 1
            if len(held) > 50_000:
                yield rows()
                held.clear()
        if held:
            yield rows()

    return run


class Lexicon:
    """Counts of telling features in toxic and other texts, and the share that is toxic at all."""

    def __init__(self, counts: dict[str, tuple[int, int]], share: float):
        self.counts, self.share = counts, share
        self.floor = self.logit(0, 0)

    def logit(self, t: float, n: float) -> float:
        q = (t + PRIOR * self.share) / (t + n + PRIOR)
        return math.log(q / (1 - q))

    def weigher(self, own: int | None = None):
        """word -> weight of its strongest feature; ``own``: leave one text with this label out of the counts."""
        whole, begin, floor = {}, {}, self.floor
        for f, (t, n) in self.counts.items():
            x = self.logit(t - (own == 1), n - (own == 0))
            if x > floor:
                (whole if f[-1] == "$" else begin)[f[:-1]] = x
        word_of, start_of = whole.get, begin.get

        def weight(word):
            best = word_of(word, floor)
            for k in (4, 5, 6)[: max(0, len(word) - 3)]:
                x = start_of(word[:k], floor)
                if x > best:
                    best = x
            return best

        return weight

    def strongest(self, own: set[str], memory: Memory) -> list[float]:
        """Weights of the strongest words of a text given by its ``spans``."""
        best = dict(chain.from_iterable(map(memory.__getitem__, own)))
        floor = self.floor
        return (sorted(best.values(), reverse=True)[:TOP] + [floor] * TOP)[:TOP]

    def memory(self, model: np.ndarray, own: int | None = None, most: int = 70_000) -> Memory:
        """Span -> its telling words and their weights; for most spans the empty tuple, which takes no space.

        A word that is only there as restored must be likelier in toxic texts than in others.
        """
        floor, lp = self.floor, model.reshape(-1).tolist()
        sure, weight = max(floor, 0.0), self.weigher(own)

        def telling(word):
            return weight(word) > sure

        def weigh(span):
            word = span if span.isalpha() else core(span)
            if word.isalpha() and (not DOUBLED.search(word) or not ODD.search(word) and not any(map(telling, variants(word)))):
                x = weight(word)  # nothing to decode: most spans
                return ((word, x),) if x > floor else ()
            if (m := TWO_WORDS.fullmatch(span)) and not DOUBLED.search(joined := m[1] + m[2]):
                x = weight(joined)
                return ((joined, x),) if x > sure else ()
            written = set() if " " in span else set(LETTERS.findall(span))
            return tuple([(w, x) for w in readings(span, lp, telling) if (x := weight(w)) > (floor if w in written else sure)])

        return Memory(weigh, most)


def logistic(x: np.ndarray, y: np.ndarray, ridge: float = 1e-2, steps: int = 50) -> np.ndarray:
    """Weights of a logistic regression by Newton's method, the constant first."""
    x = np.column_stack([np.ones(len(x)), x])
    w = np.zeros(x.shape[1])
    for _ in range(steps):
        p = 1 / (1 + np.exp(-np.clip(x @ w, -30, 30)))
        g = x.T @ (p - y) + ridge * w
        h = (x * (p * (1 - p))[:, None]).T @ x + ridge * np.eye(len(w))
        step = np.linalg.solve(h, g)
        w -= np.clip(step, -5, 5)
        if np.abs(step).max() < 1e-8:
            break
    return w


class Model:
    """What ``fit`` learned: how to score a list of texts on an executor."""

    def __init__(self, lm, words, weights, share: float):
        self.lm, self.words, self.weights, self.share = lm, words, weights, share

    def scorer(self):
        """texts -> scores, with a memory of tokens of its own."""
        if self.weights is None:
            return lambda texts: np.full(len(texts), self.share)
        words, model = self.words.value, self.lm.value
        memory = words.memory(model)

        def run(texts):
            x = np.array([words.strongest(own, memory) for own in spans(texts, model)]).reshape(len(texts), TOP)
            return 1 / (1 + np.exp(-np.clip(self.weights[0] + x @ self.weights[1:], -30, 30)))

        return run


def fit(docs: DataFrame, labels: DataFrame, rows: int = 20_000, least: int = 2) -> Model:
    """Learns from at most ``rows`` documents of ``labels`` (doc_id, toxic) outside the held-out fifth.

    Keeps every telling feature of these documents that ``least`` toxic ones have, so what reaches the
    driver is bounded by the sample; the language model covers every text.
    """
    spark = docs.sparkSession
    lm = spark.sparkContext.broadcast(language_model(docs))
    train = training_rows(docs, labels, rows)
    total = train.agg(F.count(F.when(F.col("toxic") == 1, 1)).alias("t"), F.count(F.when(F.col("toxic") == 0, 1)).alias("n")).first()
    share = total.t / (total.t + total.n) if total.t + total.n else 0.0
    if not total.t or not total.n:
        return Model(lm, None, None, share)
    counted = train.mapInArrow(_counts(lm), "feature string, t long, n long").groupBy("feature").agg(F.sum("t").alias("t"), F.sum("n").alias("n"))
    q = (F.col("t") + PRIOR * share) / (F.col("t") + F.col("n") + PRIOR)
    telling = counted.where(F.col("t") >= least).where(q >= min(0.9, 1.5 * share)).select("feature", "t", "n").collect()
    words = spark.sparkContext.broadcast(Lexicon({r.feature: (r.t, r.n) for r in telling}, share))

    def fold(batches):
        import pyarrow as pa

        from .words import chunks

        own = [words.value.memory(lm.value, k, 20_000) for k in (0, 1)]
        for batch in chunks(batches, "text"):
            y = batch.column("toxic").to_pylist()
            x = [words.value.strongest(t, own[k]) for t, k in zip(spans(batch.column("text").to_pylist(), lm.value), y)]
            yield pa.RecordBatch.from_arrays([pa.array(x, pa.list_(pa.float64())), pa.array(y, pa.int32())], ["x", "y"])

    sample = train.mapInArrow(fold, "x array<double>, y int").toPandas()
    return Model(lm, words, logistic(np.array(sample["x"].tolist()), sample["y"].to_numpy(float)), share)


def score(docs: DataFrame, labels: DataFrame, **options) -> DataFrame:
    """One row for each row of ``docs`` (doc_id, text): doc_id, held_out, score, predicted.

    See ``fit`` for the training. A null or empty text scores like one without telling words; very
    long texts are read whole. Without two classes of labels every score is the share of toxic
    ones, or 0; of several labels of one document the greater counts, null ones not. Repeated
    rows and rows with null or repeated ids are scored like others; an empty table gives no rows;
    further columns are ignored.
    """
    model = fit(docs, labels, **options)

    def run(batches):
        import pyarrow as pa

        from .words import chunks

        scores = model.scorer()
        for batch in chunks(batches, "text"):
            p = scores(batch.column("text").to_pylist())
            yield pa.RecordBatch.from_arrays([batch.column("doc_id"), batch.column("held_out"), pa.array(p), pa.array((p >= 0.5).astype(np.int32))], ["doc_id", "held_out", "score", "predicted"])

    return docs.select(F.col("doc_id").cast("long").alias("doc_id"), held_out().alias("held_out"), "text").mapInArrow(run, "doc_id long, held_out boolean, score double, predicted int")


def screen(docs: DataFrame, labels: DataFrame, threshold: float = 0.5, **options) -> DataFrame:
    """``docs`` without the rows that score ``threshold`` or more; all columns stay, nothing is shuffled.

    Null, empty and long texts, repeated rows, null ids and empty tables as in ``score``.
    """
    model = fit(docs, labels, **options)

    def run(batches):
        import pyarrow as pa

        from .words import chunks

        scores = model.scorer()
        for batch in chunks(batches, "text"):
            yield batch.filter(pa.array(scores(batch.column("text").to_pylist()) < threshold))

    return docs.mapInArrow(run, docs.schema)
