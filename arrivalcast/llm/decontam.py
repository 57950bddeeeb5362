"""Benchmark decontamination with SimHash windows and multi-index Hamming blocks.

A window of a text as long as an item is compared with the items of that length, at
every start where it can be alike enough. A shingle that few items have weighs more;
one of no item weighs most. The weight that a window shares with an item is at most that
of its shingles that items of the length have, and the weight of both together is at
least that of the window and that of the lightest item: windows that fall short of the
wanted similarity by this bound are left out, no others. Windows and items get 64-bit
SimHashes. The 64 bits are cut into ``radius + 1`` blocks: two fingerprints within the
radius agree on a whole block, so joining on (length, block, value) finds all of them.
Pairs within the radius are verified by the exact weighted Jaccard similarity of their
shingles, repeats included. DataFrame functions only.
"""

from __future__ import annotations

from math import log1p

from pyspark.sql import Column, DataFrame, Window
from pyspark.sql import functions as F

from .shared import discard, saved

SHINGLE, RADIUS, SIMILARITY = 5, 20, 0.8
BITS = 64
#: Tables made of the benchmark are broadcast up to this many bytes; larger ones are joined by shuffling.
BROADCAST_BYTES = 32_000_000
#: Room for rounding in sums of weights.
SLACK = 1e-9


def words_of(text: Column) -> Column:
    """Lower-cased words, runs outside x20 and x09 to x0D."""
    return F.filter(F.split(F.lower(F.coalesce(text, F.lit(""))), r"[ \t-\r]+"), lambda w: w != "")


def shingles_of(words: Column, size: int = SHINGLE) -> Column:
    """Hashes of all runs of ``size`` words; of the whole sequence if there are fewer; none without words."""
    n = F.size(words)
    runs = F.transform(F.sequence(F.lit(1), n - size + 1), lambda i: F.xxhash64(*[F.element_at(words, i + k) for k in range(size)]))
    return F.when(n >= size, runs).when(n > 0, F.array(F.xxhash64(F.array_join(words, " ")))).otherwise(F.array().cast("array<bigint>"))


def short_runs(words: Column, length: int) -> Column:
    """Hashes of all runs of ``length`` words, made as ``shingles_of`` makes that of a whole short sequence."""
    runs = F.transform(F.sequence(F.lit(1), F.size(words) - length + 1), lambda i: F.xxhash64(F.array_join(F.slice(words, i, length), " ")))
    return F.when(F.size(words) >= length, runs).otherwise(F.array().cast("array<bigint>"))


def simhash_of(hashes: Column) -> Column:
    """Majority fingerprint of an array of hashes."""
    votes = lambda hs, b: F.size(F.filter(hs, lambda h: F.getbit(h, b) == 1)) * 2 > F.size(hs)
    bit = lambda b: F.call_function("shiftleft", F.lit(1).cast("long"), b)
    whole = lambda hs: F.aggregate(F.sequence(F.lit(0), F.lit(BITS - 1)), F.lit(0).cast("long"), lambda x, b: F.when(votes(hs, b), x.bitwiseOR(bit(b))).otherwise(x))
    return F.transform(F.array(hashes), whole)[0]  # the array is made once, not for each bit


def blocks_of(fp: Column, radius: int = RADIUS) -> Column:
    """The ``radius + 1`` blocks of a fingerprint as an array of values."""
    many = radius + 1
    cuts = [BITS * k // many for k in range(many + 1)]
    return F.array(*[F.shiftrightunsigned(fp, a).bitwiseAND(F.lit((1 << (b - a)) - 1)) for a, b in zip(cuts, cuts[1:])])


def small(table: DataFrame, row_bytes: Column) -> DataFrame:
    """``table`` marked for a broadcast if its rows, of ``row_bytes`` each, are few enough together."""
    total = table.agg(F.sum(row_bytes)).first()[0] or 0
    return F.broadcast(table) if total <= BROADCAST_BYTES else table


def weight_of(entries: Column, keep=None) -> Column:
    """Sum of the weights of an array of structs."""
    own = entries if keep is None else F.filter(entries, keep)
    return F.aggregate(own, F.lit(0.0), lambda s, x: s + x["weight"])


def kinds_of(held: Column) -> Column:
    """Array of (h, weight, c): each distinct shingle of ``held`` (h, weight) once, with its count."""
    hs = F.transform(held, lambda x: x["h"])
    entry = lambda h, w, c: F.struct(h.alias("h"), w.alias("weight"), c.cast("int").alias("c"))
    alike = lambda h: F.filter(held, lambda x: x["h"] == h)
    repeated = F.transform(F.array_distinct(hs), lambda h: entry(h, F.element_at(alike(h), 1)["weight"], F.size(alike(h))))
    return F.when(F.size(F.array_distinct(hs)) == F.size(hs), F.transform(held, lambda x: entry(x["h"], x["weight"], F.lit(1)))).otherwise(repeated)


def windows_of(hits: DataFrame, least: DataFrame, most: float, size: int, similarity: float) -> DataFrame:
    """(doc_id, th, len, start, many, kinds, total): windows that may be alike to an item of ``len`` words.

    ``hits`` (doc_id, th, n, pos, h, weight, lens): places of a text's n words where a shingle of an item
    stands, with the lengths of the items that have it. ``many``: shingles of the window, ``kinds``
    those that items have, ``total`` the weight of all. A start between two hits sees the same first hit
    as the later one, so each hit answers for the starts behind the one before it; a frame
    holds the hits of one window, whatever the length of the text.
    """
    text = Window.partitionBy("doc_id", "th")
    own = F.array_distinct(F.flatten(F.collect_set("lens").over(text)))
    spread = hits.withColumn("all", own).withColumn("len", F.explode("all")).drop("all").join(least, "len").withColumn("own", F.array_contains("lens", F.col("len"))).withColumn("span", F.col("len") - size + 1).drop("lens")
    frame = "PARTITION BY doc_id, th, len ORDER BY pos / span RANGE BETWEEN CURRENT ROW AND 0.9999999D FOLLOWING"
    near = F.expr(f"collect_list(struct(pos, h, weight, own)) OVER ({frame})")
    before = F.lag("pos", 1, -1).over(Window.partitionBy("doc_id", "th", "len").orderBy(F.col("pos") / F.col("span")))
    rows = spread.withColumn("near", near).withColumn("before", before).where(weight_of(F.col("near"), lambda x: x["own"]) >= F.col("least") * similarity - SLACK)
    first = F.greatest(F.col("before") + 1, F.col("pos") - F.col("span") + 1, F.lit(0))
    last = F.least("pos", F.greatest(F.lit(0), F.col("n") - F.col("len")))
    rows = rows.withColumn("first", first).withColumn("last", last).where("first <= last").withColumn("start", F.explode(F.sequence("first", "last")))
    rows = rows.withColumn("held", F.filter("near", lambda x: x["pos"] < F.col("start") + F.col("span")))
    rows = rows.withColumn("many", F.least(F.col("span"), F.col("n") - size + 1 - F.col("start")))
    rows = rows.withColumn("total", weight_of(F.col("held")) + (F.col("many") - F.size("held")) * most)
    rows = rows.where(weight_of(F.col("held"), lambda x: x["own"]) >= F.greatest("least", "total") * similarity - SLACK)
    return rows.select("doc_id", "th", "len", "start", "many", kinds_of(F.col("held")).alias("kinds"), "total")


def leaks(docs: DataFrame, benchmark: DataFrame, size: int = SHINGLE, radius: int = RADIUS, similarity: float = SIMILARITY) -> DataFrame:
    """One row for each document and item that it holds: doc_id, item_id, start (word), n_words, distance, similarity.

    ``docs`` (doc_id, text), ``benchmark`` (item_id, text). Whole texts of any length. Of several windows
    the most similar counts, then the first. Null and empty texts and items hold nothing and are held
    nowhere; null ids are passed over; repeated rows count once; different texts under one id
    count together; further columns are ignored; an empty table gives no rows.
    """
    items = benchmark.where("item_id is not null").select("item_id", words_of(F.col("text")).alias("w")).where(F.size("w") > 0).dropDuplicates(["item_id", "w"])
    items = saved(items.select("item_id", F.size("w").alias("len"), shingles_of(F.col("w"), size).alias("hs")).withColumn("fp", simhash_of(F.col("hs"))).withColumn("no", F.xxhash64("item_id", "hs")), "items")
    total = items.agg(F.countDistinct("item_id")).first()[0]
    uses = items.select("item_id", "no", "len", F.explode("hs").alias("h"))
    found_in = uses.groupBy("h").agg(F.countDistinct("item_id").alias("n"), F.collect_set("len").alias("lens"))
    keys = saved(found_in.select("h", F.log(F.lit(1.0) + F.lit(float(total)) / F.col("n")).alias("weight"), "lens"), "shingles")
    heavy = uses.join(keys.select("h", "weight"), "h").groupBy("no").agg(F.sum("weight").alias("item_total"))
    items = saved(items.join(heavy, "no"), "weighed")
    least = saved(items.groupBy("len").agg(F.min("item_total").alias("least")), "least")
    near = small(keys, 24 + 4 * F.size("lens"))

    # an outer generator: for an inner one Spark infers a filter that would compute all shingles anew for each word
    texts = docs.where("doc_id is not null").select(F.col("doc_id").cast("long").alias("doc_id"), F.xxhash64("text").alias("th"), words_of(F.col("text")).alias("w"))
    find = lambda hs: texts.withColumn("hs", hs).select("doc_id", "th", F.size("w").alias("n"), F.posexplode_outer("hs").alias("pos", "h")).join(near, "h")
    hits = saved(find(shingles_of(F.col("w"), size)).where(F.col("n") >= size).distinct(), "hits")
    windows = saved(windows_of(hits, small(least, F.lit(24)), log1p(total or 1), size, similarity), "windows")
    at = ["doc_id", "th", "len", "start"]
    asked = windows.groupBy("doc_id", "th").agg(F.collect_list(F.struct("len", "start", "many")).alias("asked"))
    bodies = docs.where("doc_id is not null").select(F.col("doc_id").cast("long").alias("doc_id"), F.xxhash64("text").alias("th"), "text")
    asked = bodies.join(saved(asked, "asked"), ["doc_id", "th"]).withColumn("w", words_of(F.col("text")))
    print_of = lambda hs, x: F.struct(x["len"].alias("len"), x["start"].alias("start"), simhash_of(F.slice(hs, x["start"] + 1, x["many"])).alias("fp"))
    cut = F.transform(F.array(shingles_of(F.col("w"), size)), lambda hs: F.transform("asked", lambda x: print_of(hs, x)))[0]  # all shingles once a text
    prints = saved(asked.select("doc_id", "th", F.explode(cut).alias("x")).select("doc_id", "th", "x.*").dropDuplicates(at), "prints")
    discard(hits)
    for short in sorted(r[0] for r in least.select("len").where(F.col("len") < size).collect()):  # such an item is one shingle, and so is its window
        here = find(short_runs(F.col("w"), short)).where(F.array_contains("lens", short))
        first = saved(here.groupBy("doc_id", "th", "h", "weight").agg(F.min("pos").alias("start")).withColumn("len", F.lit(short)), "short")
        windows = windows.unionByName(first.select(*at, F.lit(1).alias("many"), kinds_of(F.array(F.struct("h", "weight"))).alias("kinds"), F.col("weight").alias("total")))
        prints = prints.unionByName(first.select(*at, F.col("h").alias("fp")))

    keyed = saved(items.select("no", "len", F.col("fp").alias("item_fp"), F.posexplode(blocks_of(F.col("fp"), radius)).alias("block", "value")), "blocks")
    probes = prints.select(*at, "fp", F.posexplode(blocks_of(F.col("fp"), radius)).alias("block", "value"))
    distance = F.bit_count(F.col("fp").bitwiseXOR(F.col("item_fp")))
    pairs = probes.join(small(keyed, F.lit(48)), ["len", "block", "value"]).withColumn("distance", distance).where(F.col("distance") <= radius)
    # a pair that agrees on several blocks is verified in the first of them only
    agree = F.array_position(F.zip_with(blocks_of(F.col("fp"), radius), blocks_of(F.col("item_fp"), radius), lambda a, b: a == b), F.lit(True)) - 1
    pairs = pairs.where(F.col("block") == agree).select(*at, "no", "distance")
    whole = small(items.select("no", "item_id", F.col("hs").alias("item_hs"), "item_total", (F.size(F.array_distinct("hs")) < F.size("hs")).alias("repeats")), 64 + 8 * F.size("item_hs"))
    pairs = pairs.join(windows.select(*at, "kinds", "total"), at).join(whole, "no")
    times = lambda h: F.when(~F.array_contains("item_hs", h), 0).when(~F.col("repeats"), 1).otherwise(F.size(F.filter("item_hs", lambda y: y == h)))
    low = F.aggregate("kinds", F.lit(0.0), lambda s, k: s + k["weight"] * F.least(k["c"], times(k["h"])))
    alike = F.round(F.try_divide("low", F.col("item_total") + F.col("total") - F.col("low")), 12)
    checked = pairs.withColumn("low", low).withColumn("similarity", alike).where(F.col("similarity") >= similarity)
    best = F.max(F.struct("similarity", (-F.col("start")).alias("back"), "len", "distance"))
    found = checked.groupBy("doc_id", "item_id").agg(best.alias("b"))
    return found.select("doc_id", "item_id", (-F.col("b.back")).alias("start"), F.col("b.len").alias("n_words"), F.col("b.distance").cast("int").alias("distance"), "b.similarity")


def clean(docs: DataFrame, benchmark: DataFrame, **options) -> DataFrame:
    """``docs`` without the documents that hold an item; all columns, repeated rows and null ids stay. Else as ``leaks``."""
    gone = saved(leaks(docs, benchmark, **options).select("doc_id").distinct(), "leaks")
    return docs.join(gone, "doc_id", "left_anti").select(*docs.columns)
