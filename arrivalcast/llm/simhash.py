"""Near-duplicate grouping by SimHash and covering locality-sensitive hashing.

Fingerprints: one bit is set where more than half of the shingle hashes set it.

Candidates: structured masks. Every bit position gets a non-zero vector of r + 1
bits, and table v keeps the positions whose vector has an odd inner product with v.
For any r positions there is a non-zero v orthogonal to all their vectors, so two
fingerprints that differ in at most r bits agree on all kept bits of some table:
2**(r+1) - 1 tables, no false negatives.

Links: the members of a bucket are linked exactly, without forming its pairs. They
agree on the bits that its table keeps, so two of them are within 2k bits if and only
if the balls of radius k around them meet on the other bits. A ball centre has few
possible members (28 for k = 1), so even a bucket with a third of the corpus spreads
evenly. A table that is left out loses the links that no other table proposes.
"""

from __future__ import annotations

import hashlib
from itertools import combinations

import numpy as np
from pyspark.sql import Column, DataFrame, Window
from pyspark.sql import functions as F

from .components import connected_components
from .shared import discard, saved
from .words import SEED, chunks

BITS = 64
LOWER = bytes.maketrans(b"ABCDEFGHIJKLMNOPQRSTUVWXYZ", b"abcdefghijklmnopqrstuvwxyz")
#: Byte value -> its eight bits spread over the eight bytes of a word, lowest bit first.
SPREAD = np.array([sum(((v >> b) & 1) << (8 * b) for b in range(8)) for v in range(256)], np.uint64)
FULL = 255


def covering_masks(radius: int = 2, bits: int = BITS) -> list[int]:
    """Masks, one for each non-zero vector of radius + 1 bits, that keep positions of odd inner product."""
    vectors = [1 + i % (2 ** (radius + 1) - 1) for i in range(bits)]
    return [sum(1 << i for i, m in enumerate(vectors) if (m & v).bit_count() % 2) for v in range(1, 2 ** (radius + 1))]


def shingle_hashes(text: bytes, size: int) -> list[int]:
    """XXH64 of each run of ``size`` words; of the whole sequence if there are fewer; nothing without words."""
    import xxhash

    words = text.translate(LOWER).split()
    if not words:
        return []
    digest = xxhash.xxh64_intdigest
    if len(words) <= size:
        return [digest(b" ".join(words), SEED)]
    joined, ends, at = b" ".join(words), [], -1
    for w in map(len, words):
        at += w + 1
        ends.append(at)
    starts = [0, *[e + 1 for e in ends]]
    return [digest(joined[a:b], SEED) for a, b in zip(starts, ends[size - 1 :])]


def majority(hashes: np.ndarray, counts: np.ndarray) -> np.ndarray:
    """Fingerprints of consecutive groups of hashes, ``counts[i]`` in group i (0 gives 0).

    Byte k of every hash is spread to eight byte counters; runs of at most 255 hashes
    are summed in one machine word, then the runs of a group.
    """
    out = np.zeros(len(counts), np.uint64)
    some = np.flatnonzero(counts)
    if not len(some):
        return out
    sizes = counts[some]
    parts = -(-sizes // FULL)
    first = np.concatenate([[0], np.cumsum(sizes)[:-1]])
    begin = np.concatenate([[0], np.cumsum(parts)[:-1]])
    within = np.arange(parts.sum()) - np.repeat(begin, parts)
    cuts = np.repeat(first, parts) + within * FULL
    octets = hashes.view(np.uint8).reshape(-1, 8)
    prints = np.zeros(len(some), np.uint64)
    for k in range(8):
        sums = np.add.reduceat(SPREAD[octets[:, k]], cuts)
        set_bits = np.add.reduceat(sums.view(np.uint8).reshape(-1, 8).astype(np.int64), begin, axis=0)
        over = set_bits * 2 > sizes[:, None]
        prints |= (over @ (1 << np.arange(8))).astype(np.uint64) << np.uint64(8 * k)
    out[some] = prints
    return out


def fingerprints(docs: DataFrame, size: int, samples: int = 0, sample_size: int = 8) -> DataFrame:
    """(doc_id, text) -> (doc_id, fp) and, if ``samples``, digest, n and keys array<long>.

    digest is the SHA-256 of the text, n the number of distinct shingles, the keys are sampled SimHashes.

    Whole texts, null as empty. A sampled SimHash is the SimHash of those distinct shingles
    that fall into one of ``samples`` classes of their hash, thinned to about ``sample_size``
    for each class. The thinning rate is a power of two that depends on the number of distinct
    shingles; a text near the next step also gives the keys of that step, so two texts whose
    counts differ by less than a fifth share a rate.
    """
    schema = "doc_id long, fp long" + (", digest binary, n int, keys array<long>" if samples else "")

    def sampled(h: np.ndarray, counts: np.ndarray) -> tuple[list[int], list[list[int]]]:
        sizes, rows, at = [], [], 0
        for c in counts:
            own = np.unique(h[at : at + c])
            at += c
            sizes.append(len(own))
            keys: list[int] = []
            steps = {max(0, int(np.floor(np.log2(max(1.0, x) / (samples * sample_size)))) + 1) if x > samples * sample_size else 0 for x in (len(own), len(own) / 0.8)}
            for step in sorted(steps):
                kept = own[(own >> np.uint64(40)) & np.uint64((1 << step) - 1) == 0]
                classes = int(min(samples, max(1, len(kept) // 4)))
                classes = 1 << (classes.bit_length() - 1)
                for many in {classes, classes * 2 if classes * 2 <= samples else classes}:
                    part = (kept & np.uint64(many - 1)).astype(np.int64)
                    order = np.argsort(part, kind="stable")
                    held = np.bincount(part, minlength=many)
                    prints = majority(np.ascontiguousarray(kept[order]), held)
                    salt = np.uint64((0x9E3779B97F4A7C15 * (step * 64 + many)) % (1 << 64))
                    mixed = (prints ^ (np.arange(many, dtype=np.uint64) * np.uint64(0xC2B2AE3D27D4EB4F)) ^ salt)[held >= (2 if len(own) >= 4 else 1)]
                    keys += mixed.view(np.int64).tolist()
            rows.append(keys)
        return sizes, rows

    def run(batches):
        import pyarrow as pa

        for batch in chunks(batches, "text"):
            flat: list[int] = []
            counts = np.zeros(batch.num_rows, np.int64)
            texts = batch.column("text").cast(pa.binary()).to_pylist()
            for i, text in enumerate(texts):
                own = shingle_hashes(text or b"", size)
                counts[i] = len(own)
                flat += own
            h = np.array(flat, np.uint64)
            arrays = [batch.column("doc_id"), pa.array(majority(h, counts).view(np.int64))]
            if samples:
                sizes, keys = sampled(h, counts)
                arrays += [pa.array([hashlib.sha256(t or b"").digest() for t in texts], pa.binary()), pa.array(sizes, pa.int32()), pa.array(keys, pa.list_(pa.int64()))]
            yield pa.RecordBatch.from_arrays(arrays, ["doc_id", "fp", "digest", "n", "keys"][: len(arrays)])

    return docs.select(F.col("doc_id").cast("long").alias("doc_id"), "text").mapInArrow(run, schema)


def _signed(value: int) -> int:
    return value - (1 << 64) if value >> 63 else value


def bucketed(prints: DataFrame, masks: list[int]) -> DataFrame:
    """(fp, table, key) of the distinct fingerprints ``prints`` (fp) for each bucket that holds two or more."""
    keyed = prints.select("fp", F.posexplode(F.array(*[F.col("fp").bitwiseAND(F.lit(_signed(m))) for m in masks])).alias("table", "key"))
    full = saved(keyed.groupBy("table", "key").agg(F.count(F.lit(1)).alias("n")).where("n > 1").select("table", "key"), "buckets")
    return keyed.join(full, ["table", "key"], "left_semi").select("fp", "table", "key")


def meetings(prints: DataFrame, radius: int = 2, masks: list[int] | None = None) -> DataFrame:
    """(table, centre, members): the fingerprints of a bucket, two or more, within radius / 2 bits of a centre.

    Radius is even. Each member of a bucket is sent to the centres that differ from it in up to
    radius / 2 of the bits its table doesn't keep; the others are the same throughout the bucket.
    """
    if radius % 2:
        raise ValueError("radius must be even")
    masks = covering_masks(radius) if masks is None else masks
    free = [[i for i in range(BITS) if not m >> i & 1] for m in masks]
    flips = [[_signed(sum(1 << i for i in c)) for k in range(radius // 2 + 1) for c in combinations(bits, k)] for bits in free]
    own = F.element_at(F.array(*[F.array(*map(F.lit, f)) for f in flips]), F.col("table") + 1)
    spread = bucketed(prints, masks).select("fp", "table", F.explode(F.transform(own, lambda x: F.col("fp").bitwiseXOR(x))).alias("centre"))
    return spread.groupBy("table", "centre").agg(F.collect_list("fp").alias("members")).where(F.size("members") > 1)


def links(prints: DataFrame, radius: int = 2, masks: list[int] | None = None) -> DataFrame:
    """Edges (src, dst) over distinct fingerprints that connect exactly those within ``radius`` bits.

    The members of a centre are pairwise within the radius, so a star joins them.
    """
    return meetings(prints, radius, masks).select(F.array_min("members").alias("dst"), F.explode("members").alias("src")).where("src <> dst").distinct()


def group_fingerprints(fps: DataFrame, radius: int = 2) -> DataFrame:
    """(doc_id, fp) -> (doc_id, fp, component_id): the smallest doc_id reachable over links of ``radius`` bits."""
    prints = saved(fps.groupBy("fp").agg(F.min("doc_id").alias("least")), "prints")
    roots = connected_components(links(prints.select("fp"), radius))
    placed = saved(prints.join(roots.withColumnRenamed("node", "fp"), "fp", "left").select("fp", "least", F.coalesce("root", "fp").alias("root")), "roots")
    named = placed.groupBy("root").agg(F.min("least").alias("component_id"))
    final = saved(placed.join(named, "root").select("fp", "component_id"), "classes")
    return fps.join(final, "fp").select("doc_id", "fp", "component_id")


def simhash_groups(docs: DataFrame, size: int = 3, radius: int = 2) -> DataFrame:
    """One row for each row of ``docs`` (doc_id, text): doc_id, fingerprint, component_id.

    Whole texts of any length. Null and empty texts have fingerprint zero and link like any other.
    A null doc_id keeps its row and never names a component unless all ids of the component are
    null. Repeated rows stay repeated; further columns are ignored; an empty table gives no rows.
    """
    fps = saved(fingerprints(docs, size), "fps")
    out = group_fingerprints(fps, radius)
    return out.select("doc_id", F.lpad(F.lower(F.hex("fp")), 16, "0").alias("fingerprint"), "component_id")


def _digested(batches):
    """Batches of (doc_id, text) as (doc_id, digest, body), the text compressed for a shuffle."""
    import pyarrow as pa
    import zstandard

    pack = zstandard.ZstdCompressor(level=1).compress
    for batch in chunks(batches, "text"):
        texts = [t or b"" for t in batch.column("text").cast(pa.binary()).to_pylist()]
        digests = [hashlib.sha256(t).digest() for t in texts]
        yield pa.RecordBatch.from_arrays([batch.column("doc_id"), pa.array(digests, pa.binary()), pa.array([pack(t) for t in texts], pa.binary())], ["doc_id", "digest", "body"])


def similarities(pairs: DataFrame, bodies: DataFrame, size: int) -> DataFrame:
    """(src, dst, sim): Jaccard similarity of the sets of shingles of both texts of each pair (src, dst).

    ``bodies`` (node, body): compressed texts, joined to both ends; a text that is the same end
    of many pairs is cut into shingles once for a run of them.
    """

    def run(batches):
        import pyarrow as pa
        import zstandard

        unpack = zstandard.ZstdDecompressor().decompress
        cached: dict[int, tuple[bytes, frozenset]] = {}

        def shingles(i, body):
            if i not in cached or cached[i][0] != body:
                if len(cached) >= 16:
                    cached.clear()
                cached[i] = (body, frozenset(shingle_hashes(unpack(body), size)))
            return cached[i][1]

        for batch in batches:
            sims = []
            for i, j, a, b in zip(*(batch.column(c).to_pylist() for c in ("src", "dst", "a", "b"))):
                if a == b:
                    sims.append(1.0)
                    continue
                x, y = shingles(i, a), shingles(j, b)
                both = len(x & y)
                either = len(x) + len(y) - both
                sims.append(both / either if either else 1.0)
            yield pa.RecordBatch.from_arrays([batch.column("src"), batch.column("dst"), pa.array(sims, pa.float64())], ["src", "dst", "sim"])

    both = pairs.join(bodies.toDF("src", "a"), "src").join(bodies.toDF("dst", "b"), "dst")
    return both.select("src", "dst", "a", "b").mapInArrow(run, "src long, dst long, sim double").groupBy("src", "dst").agg(F.max("sim").alias("sim"))


def prefixes(nodes: DataFrame, bodies: DataFrame, size: int, similarity: float, common: int = 100_000) -> DataFrame:
    """(key, node, n, side, left, parity): ``nodes`` (node) by their rarest shingles, so that alike texts of different sides, or of side 0, share a key.

    Two sets of n and m shingles that are ``similarity`` alike have s / (1 + s) * (n + m) in common, at least. In any order that
    holds for all texts the first common one stands where so many are left in either. So a text gives, for each class of
    sizes that an alike text may have, its shingles up to that place; the key names the shingle and both classes, the side
    the text's own: 0 if the classes are one, else 1 for the smaller and 2 for the larger, and ``left`` how many shingles stand from there on.
    ``parity`` has for each of 64 classes of hashes whether an odd number of those shingles fall into it: the bits in which two texts
    differ are at most the shingles that only one of them has from there on. The order puts the ``common`` most
    frequent shingles last, the most frequent of all behind the others; it decides how many texts share a key, not which
    alike ones do. Texts without shingles share one key.
    """
    own = saved(bodies.join(nodes, "node", "left_semi"), "prefixed")

    def cut(batch):
        import zstandard

        unpack = zstandard.ZstdDecompressor().decompress
        return [np.unique(np.array(shingle_hashes(unpack(b), size), np.uint64)) for b in batch.column("body").to_pylist()]

    def number(batches):
        import pyarrow as pa

        for batch in batches:
            if batch.num_rows:
                hashes, many = np.unique(np.concatenate(cut(batch)), return_counts=True)
                yield pa.RecordBatch.from_arrays([pa.array(hashes.view(np.int64)), pa.array(many)], ["hash", "many"])

    counted = own.select("body").mapInArrow(number, "hash long, many long").groupBy("hash").agg(F.sum("many").alias("many")).where("many > 2")
    frequent = np.array([r.hash for r in counted.orderBy("many", "hash", ascending=False).limit(common).collect()][::-1], np.int64).view(np.uint64)
    order = np.argsort(frequent)
    known = frequent[order]

    grade = lambda n: int(np.log(n) / np.log(1.1) + 1e-9)  # noqa: E731  never decreases with n

    def first(batches):
        import pyarrow as pa
        import xxhash

        least: dict[int, int] = {}
        for batch in batches:
            keys, nodes, sizes, sides, lefts, parities = [], [], [], [], [], []
            for held, node in zip(cut(batch), batch.column("node").to_pylist()):
                n = len(held)
                at = np.searchsorted(known, held)
                seen = at < len(known)
                seen[seen] = known[at[seen]] == held[seen]
                place = np.full(n, -1, np.int64)
                place[seen] = order[at[seen]]
                ordered, runs = held[np.lexsort((held, place))], []
                parity = np.bitwise_xor.accumulate(np.uint64(1) << (ordered[::-1] >> np.uint64(20) & np.uint64(63)))[::-1].view(np.int64) if n else np.zeros(1, np.int64)
                low, high = int(np.ceil(similarity * n - 1e-9)), int(n / similarity + 1e-9)
                for c in range(grade(low), grade(high) + 1) if n else ():
                    if c not in least:
                        least[c] = next(m for m in range(max(1, int(1.1**c) - 2), int(1.1 ** (c + 1)) + 3) if grade(m) >= c)
                    both = int(np.ceil(similarity / (1 + similarity) * (n + max(low, least[c])) - 1e-9))
                    own_class = grade(n)
                    salt = np.uint64(xxhash.xxh64_intdigest(b"%d %d" % (min(c, own_class), max(c, own_class)), SEED))
                    runs.append((ordered[: max(0, n - both + 1)] ^ salt, 0 if c == own_class else 1 if c > own_class else 2))
                for run, side in runs if n else [(np.zeros(1, np.uint64), 0)]:
                    keys.append(run.view(np.int64))
                    nodes.append(np.full(len(run), node, np.int64))
                    sizes.append(np.full(len(run), n, np.int32))
                    sides.append(np.full(len(run), side, np.int32))
                    lefts.append(n - np.arange(len(run), dtype=np.int32))
                    parities.append(parity[: len(run)])
            if keys:
                yield pa.RecordBatch.from_arrays([pa.array(np.concatenate(x)) for x in (keys, nodes, sizes, sides, lefts, parities)], ["key", "node", "n", "side", "left", "parity"])

    made = saved(own.select("node", "body").mapInArrow(first, "key long, node long, n int, side int, left int, parity long"), "prefixes")
    discard(own)
    return made


def relabelled(labels: DataFrame | None, links: DataFrame) -> DataFrame:
    """``labels`` (node, label: the smallest node reachable) after further ``links`` (src, dst), saved; only the new links are followed."""
    if labels is None:
        return saved(connected_components(links).select("node", F.col("root").alias("label")), "labels")
    of = lambda end, name: labels.select(F.col("node").alias(end), F.col("label").alias(name))
    ends = links.join(of("src", "a"), "src", "left").join(of("dst", "b"), "dst", "left")
    roots = saved(connected_components(ends.select(F.coalesce("a", "src").alias("src"), F.coalesce("b", "dst").alias("dst"))), "roots")
    moved = labels.join(roots.withColumnRenamed("node", "label"), "label", "left").select("node", F.coalesce("root", "label").alias("label"))
    added = roots.join(labels, "node", "left_anti").select("node", F.col("root").alias("label"))
    made = saved(moved.unionByName(added), "labels")
    discard(roots)
    return made


def bucket_links(rest: DataFrame, bodies: DataFrame, size: int, similarity: float, plain: int = 3) -> DataFrame:
    """Edges (src, dst) that connect, in each bucket ``key`` of ``rest`` (key, node, n), all alike texts.

    ``n`` is the number of distinct shingles. Rounds go on until the members left in every bucket are
    known to be connected. In each, 1, then 2, 4, ... leaders meet all other members, whole texts decide, and the leaders
    leave. Members that earlier links connect carry one label and aren't compared; leaders are taken from
    the smallest labels of a bucket first, so a large group of copies meets the few others, not itself.

    Texts that are left after ``plain`` leaders of each bucket share buckets by what is common to unlike texts. They are
    dealt anew by their rarest shingles (``prefixes``), which any two alike ones share, and worked off in the same rounds.
    At the first shingle that two texts share, what stands before it in either and the differing bits of ``parity`` are shingles
    that only one has; a member and a leader where these are too many for the similarity make no pair.

    Each round's links are put on top of the labels so far, so a link is followed to its component once.
    """
    slack = 1e-9
    judged: DataFrame | None = None
    labels: DataFrame | None = None
    rest = rest.withColumn("side", F.lit(0)).withColumn("left", F.col("n")).withColumn("parity", F.lit(0).cast("long"))
    columns = ["node", "n", "label", "side", "left", "parity"]
    as_lead = [F.col(c).alias("lead" if c == "node" else f"lead_{c}") for c in columns]
    leaders, met_by, dealt = 1, 0, False
    while True:
        if met_by >= plain and not dealt:
            sparse = prefixes(rest.select("node").distinct(), bodies, size, similarity)
            discard(rest)
            rest, leaders, dealt = sparse, 1, True
        named = rest.withColumn("label", F.col("node")) if labels is None else rest.join(labels, "node", "left").withColumn("label", F.coalesce("label", "node"))
        if labels is None:  # no links yet: buckets of one member go without a window
            named = named.join(rest.groupBy("key").agg(F.count(F.lit(1)).alias("many")).where("many > 1").select("key"), "key", "left_semi")
        named = saved(named, "named")
        classes = named.groupBy("key", "label").agg(F.count(F.lit(1)).alias("same"), F.min("side").alias("a"), F.max("side").alias("z"))
        open_keys = classes.groupBy("key").agg(F.count(F.lit(1)).alias("classes"), F.min("a").alias("a"), F.max("z").alias("z")).where("classes > 1 and (a = 0 or a <> z)").select("key")
        held = saved(named.join(open_keys, "key", "left_semi"), "held")
        discard(rest)
        if held.isEmpty():
            break
        if leaders == 1:
            first = held.join(classes, ["key", "label"]).groupBy("key").agg(F.min(F.struct("same", *columns)).alias("h")).select("key", "h.*")
        else:
            order = Window.partitionBy("key").orderBy("same", "node")
            first = held.join(classes, ["key", "label"]).withColumn("rank", F.row_number().over(order)).where(F.col("rank") <= leaders)
        first = saved(first.select("key", *as_lead), "leaders")
        apart = F.col("n") - F.col("left") + F.col("lead_n") - F.col("lead_left") + F.bit_count(F.col("parity").bitwiseXOR(F.col("lead_parity")))
        met = held.join(first, "key").where((F.col("label") != F.col("lead_label")) & (F.least("n", "lead_n") >= (similarity - slack) * F.greatest("n", "lead_n")) & ((F.col("side") == 0) | (F.col("side") != F.col("lead_side"))) & (F.least("left", "lead_left") >= (similarity / (1 + similarity) - slack) * (F.col("n") + F.col("lead_n"))) & (apart <= ((1 - similarity) / (1 + similarity) + slack) * (F.col("n") + F.col("lead_n"))))
        pairs = met.select(F.greatest("node", "lead").alias("src"), F.least("node", "lead").alias("dst")).distinct()
        if judged is not None:
            pairs = pairs.join(judged, ["src", "dst"], "left_anti")
        fresh = saved(similarities(saved(pairs, "pairs"), bodies, size), "judged")
        judged = fresh if judged is None else judged.unionByName(fresh)
        rest = saved(held.join(first.select("key", F.col("lead").alias("node")), ["key", "node"], "left_anti").select("key", "node", "n", "side", "left", "parity"), "keys")
        labels = relabelled(labels, fresh.where(F.col("sim") >= similarity).select("src", "dst"))
        discard(named)
        discard(held)
        met_by += leaders
        leaders *= 2
    none = rest.sparkSession.createDataFrame([], "src long, dst long")
    return none if judged is None else judged.where(F.col("sim") >= similarity).select("src", "dst")


def near_duplicates(docs: DataFrame, size: int = 5, similarity: float = 0.8, radius: int = 2, samples: int = 16) -> DataFrame:
    """(doc_id, component_id) for texts whose sets of ``size``-word shingles are ``similarity`` alike.

    A Jaccard similarity s moves each bit with probability acos(2s / (1 + s)) / pi, about
    0.15 at 0.8, far more than a covering radius of a few bits can reach on 64 bits. So beside
    the buckets of the covering tables on whole fingerprints, sampled SimHashes (see ``fingerprints``)
    propose texts, as do equal fingerprints. Each distinct text is a node of its own, so identical texts
    are in one component from the start. Whole texts decide (``bucket_links``): two that share a
    bucket and are alike end in one component.

    Null and empty texts are alike to each other and to nothing else; a text of fewer than ``size``
    words is one shingle. Very long texts are read whole. Rows with a null doc_id are left out;
    repeated rows, and different texts under one doc_id, share a component, named by the smallest
    doc_id. Further columns are ignored; an empty table gives no rows.
    """
    fps = saved(fingerprints(docs.where("doc_id is not null"), size, samples), "fps")
    texts = fps.groupBy("digest").agg(F.min(F.struct("doc_id", "fp", "n", "keys")).alias("t"))
    texts = saved(texts.select(F.monotonically_increasing_id().alias("node"), "digest", "t.*"), "texts")
    prints = saved(texts.select("fp").distinct(), "prints")
    close = bucketed(prints, covering_masks(radius)).select("fp", F.xxhash64("table", "key", F.lit("cover")).alias("key"))
    keyed = texts.select("node", "n", F.explode(F.concat("keys", F.array(F.xxhash64("fp", F.lit("whole"))))).alias("key"))
    keyed = keyed.unionByName(texts.join(close, "fp").select("node", "n", "key"))
    rest = saved(keyed.select("key", "node", "n").distinct(), "keys")
    shared = rest.groupBy("key").agg(F.count(F.lit(1)).alias("many")).where("many > 1")
    ends = texts.join(rest.join(shared, "key", "left_semi").select("node").distinct(), "node", "left_semi").select("node", "digest", F.col("doc_id").alias("least"))
    packed = docs.select(F.col("doc_id").cast("long").alias("doc_id"), "text").mapInArrow(_digested, "doc_id long, digest binary, body binary")
    bodies = saved(packed.withColumnRenamed("digest", "own").join(ends, (F.col("own") == F.col("digest")) & (F.col("doc_id") == F.col("least"))).select("node", "body"), "bodies")
    # an id with several texts joins them, as identical texts are joined by their node
    held = fps.select("doc_id", "digest").distinct().join(texts.select("node", "digest"), "digest").select("doc_id", "node")
    repeated = held.groupBy("doc_id").agg(F.min("node").alias("dst"), F.max("node").alias("last")).where("dst <> last").drop("last")
    by_id = held.join(repeated, "doc_id").where("node <> dst").select(F.col("node").alias("src"), "dst")
    checked = saved(bucket_links(rest, bodies, size, similarity).unionByName(by_id), "checked")
    placed = texts.select("node", "digest", "doc_id").join(connected_components(checked), "node", "left").select("digest", "doc_id", F.coalesce("root", "node").alias("root"))
    placed = saved(placed, "groups")
    named = placed.groupBy("root").agg(F.min("doc_id").alias("component_id"))
    return fps.select("doc_id", "digest").join(placed.join(named, "root").select("digest", "component_id"), "digest").select("doc_id", "component_id")


def keep_one(docs: DataFrame, **options) -> DataFrame:
    """``docs`` without the near copies: of each group the smallest doc_id stays, with all rows that repeat it; null ids stay.

    All columns stay, whatever their names; nulls, empty and long texts as in ``near_duplicates``.
    """
    groups = near_duplicates(docs, **options)
    gone = saved(groups.where("doc_id <> component_id").select("doc_id").distinct(), "copies")
    return docs.join(gone, "doc_id", "left_anti").select(*docs.columns)
