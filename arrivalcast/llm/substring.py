"""Removal of repeated passages by difference-cover anchors.

A difference cover D modulo v has, for any two positions i and j, an offset k < v
with i + k and j + k both at positions of D modulo v. So if two texts share a run of
``window`` words, wherever it lies in either, they share a shorter run ("anchor") of
``window - v + 1`` words that starts at a cover position in both. Only anchors are
hashed and shuffled at first, six of every 31 positions; those found in two documents
are then extended to all whole windows around them, which are compared exactly.

Copies of a whole sequence of words need none of this: all but the one with the
smallest id go. They count as one when anchors are looked for, so that only passages
of different texts are extended. Texts travel compressed when they are joined.
"""

from __future__ import annotations

import numpy as np
from pyspark.sql import DataFrame
from pyspark.sql import functions as F

from .shared import discard, release, saved
from .words import ByteWords, chunks, compressed, restored

#: A difference set modulo 31; each non-zero residue is one difference of two members.
PERIOD, COVER = 31, (1, 5, 11, 24, 25, 27)
WINDOW = 50


def _signed(x: int) -> int:
    return x - (1 << 64) if x >> 63 else x


def _anchors(window: int, period: int, cover: tuple[int, ...]):
    def run(batches):
        import pyarrow as pa

        inside = np.isin(np.arange(period), cover)
        for batch in chunks(batches, "text"):
            parts = []
            for i, th, text in zip(batch.column("doc_id").to_pylist(), batch.column("th").to_pylist(), batch.column("text").cast(pa.binary()).to_pylist()):
                words = ByteWords(text or b"")
                if i is None or words.n < window:
                    continue
                h = words.hashes(window - period + 1)
                pos = np.flatnonzero(inside[np.arange(len(h)) % period])
                a, b = words.whole()
                parts.append((h[pos], np.full(len(pos), i, np.int64), np.full(len(pos), th, np.int64), np.full(len(pos), a, np.uint64), np.full(len(pos), b, np.uint64), pos.astype(np.int32)))
            if parts:
                h, i, th, a, b, pos = map(np.concatenate, zip(*parts))
                yield pa.RecordBatch.from_arrays([pa.array(h.view(np.int64)), pa.array(i), pa.array(th), pa.array(a.view(np.int64)), pa.array(b.view(np.int64)), pa.array(pos)], ["anchor", "doc_id", "th", "seq", "seq2", "pos"])

    return run


def _windows(window: int, period: int):
    def run(batches):
        import pyarrow as pa

        for batch, texts in restored(batches):
            parts = []
            for i, th, text, at in zip(batch.column("doc_id").to_pylist(), batch.column("th").to_pylist(), texts, batch.column("at")):
                words = ByteWords(text)
                n = words.n - window + 1
                if n < 1:
                    continue
                at = np.asarray(at.values, np.int64)
                edge = np.zeros(n + 1, np.int64)
                at = at[at - period + 1 < n]
                np.add.at(edge, np.maximum(at - period + 1, 0), 1)
                np.add.at(edge, np.minimum(at + 1, n), -1)
                pos = np.flatnonzero(np.cumsum(edge[:n]) > 0)
                parts.append((words.hashes(window)[pos], (words.hashes(window, second=True)[pos] >> np.uint64(32)).astype(np.uint32), np.full(len(pos), i, np.int64), np.full(len(pos), th, np.int64), pos.astype(np.int32)))
            if parts:
                h, g, i, th, pos = map(np.concatenate, zip(*parts))
                yield pa.RecordBatch.from_arrays([pa.array(h.view(np.int64)), pa.array(g.view(np.int32)), pa.array(i), pa.array(th), pa.array(pos)], ["h", "g", "doc_id", "th", "pos"])

    return run


def _cut(window: int):
    def run(batches):
        import pyarrow as pa

        for batch, texts in restored(batches):
            rows = []
            for text, hits, copy in zip(texts, batch.column("hits"), batch.column("copy").to_pylist()):
                words = ByteWords(text)
                n, gone, kept = words.n, 0, words.joined()
                if copy:
                    gone, kept = n, b""
                elif hits.is_valid:
                    at = np.asarray(hits.values, np.int64)
                    edge = np.zeros(n + 1, np.int64)
                    np.add.at(edge, at, 1)
                    np.add.at(edge, at + window, -1)
                    covered = np.cumsum(edge[:n]) > 0
                    gone = int(covered.sum())
                    listed = kept.split(b" ")
                    kept = b" ".join([listed[k] for k in np.flatnonzero(~covered)])
                rows.append((n, gone, kept))
            n, gone, kept = zip(*rows)
            yield pa.RecordBatch.from_arrays([batch.column("doc_id"), pa.array(n, pa.int64()), pa.array(gone, pa.int64()), pa.array(kept, pa.binary()).cast(pa.string())], ["doc_id", "n_words", "n_removed", "kept"])

    return run


def remove_repeats(docs: DataFrame, window: int = WINDOW, period: int = PERIOD, cover: tuple[int, ...] = COVER) -> DataFrame:
    """One row for each row of ``docs`` (doc_id, text): doc_id, n_words, n_removed, kept.

    ``kept`` is the text without each word that lies in a run of ``window`` words which also
    starts in a document of a smaller doc_id, words joined by one space. Runs are judged on
    the input. Null and empty texts have no words; a row with a null doc_id loses nothing and
    removes nothing; rows that repeat a doc_id are judged each for itself and do not remove
    from one another. Further columns are ignored; an empty table gives no rows.
    """
    if period > window:
        raise ValueError("the period must not exceed the window")
    spark = docs.sparkSession
    # the hash of the text stands beside the id, so a repeated id is as many texts as it has
    source = docs.select(F.col("doc_id").cast("long").alias("doc_id"), F.xxhash64("text").alias("th"), "text")
    own = ["doc_id", "th"]
    bodies = source.mapInArrow(compressed, "doc_id long, th long, body binary")
    anchors = saved(source.mapInArrow(_anchors(window, period, cover), "anchor long, doc_id long, th long, seq long, seq2 long, pos int"), "anchors")
    texts = saved(anchors.select(*own, "seq", "seq2").distinct(), "texts")
    least = saved(texts.groupBy("seq", "seq2").agg(F.min("doc_id").alias("least"), F.count(F.lit(1)).alias("n")).where("n > 1").drop("n"), "least")
    copies = saved(texts.join(least, ["seq", "seq2"]).where("doc_id > least").select(*own), "copies")
    shared = saved(anchors.groupBy("anchor").agg(F.min("seq").alias("a"), F.max("seq").alias("b")).where("a < b").select("anchor"), "shared")
    release(spark)
    found = anchors.select("anchor", *own, "pos").join(shared, "anchor", "left_semi").groupBy(*own).agg(F.collect_set("pos").alias("at"))
    at = saved(found.join(copies, own, "left_anti"), "positions")
    for t in (anchors, texts, least, shared):
        discard(t)
    release(spark)
    windows = saved(bodies.join(at, own).mapInArrow(_windows(window, period), "h long, g int, doc_id long, th long, pos int"), "windows")
    discard(at)
    release(spark)
    first = saved(windows.groupBy("h", "g").agg(F.min("doc_id").alias("least"), F.max("doc_id").alias("most")).where("least < most").select("h", "g", "least"), "first")
    release(spark)
    hits = saved(windows.join(first, ["h", "g"]).where("doc_id > least").groupBy(*own).agg(F.collect_set("pos").alias("hits")), "hits")
    discard(windows)
    discard(first)
    release(spark)
    marks = hits.join(copies.withColumn("copy", F.lit(True)), own, "full").select(*own, "hits", "copy")
    return bodies.join(marks, own, "left").mapInArrow(_cut(window), "doc_id long, n_words long, n_removed long, kept string")


def repeats_digest(docs: DataFrame) -> DataFrame:
    """``remove_repeats`` with the kept text as its SHA-256."""
    return remove_repeats(docs).select("doc_id", "n_words", "n_removed", F.sha2("kept", 256).alias("kept_sha256"))


SQL = """
WITH words AS (
  SELECT doc_id, CASE WHEN trim(regexp_replace(coalesce(text, ''), '[\\x20\\x09-\\x0D]+', ' ', 'g'), ' ') = '' THEN []
         ELSE string_split(trim(regexp_replace(coalesce(text, ''), '[\\x20\\x09-\\x0D]+', ' ', 'g'), ' '), ' ') END AS w FROM documents),
wins AS (
  SELECT doc_id, p, md5(array_to_string(w[p:p + 49], ' ')) AS h
  FROM (SELECT doc_id, w, unnest(generate_series(1, len(w) - 49)) AS p FROM words WHERE len(w) >= 50)),
least AS (SELECT h, min(doc_id) AS m FROM wins GROUP BY h),
hit AS (SELECT doc_id, p FROM wins JOIN least USING (h) WHERE doc_id > m),
gone AS (SELECT DISTINCT doc_id, p + k AS q FROM hit, (SELECT unnest(generate_series(0, 49)) AS k)),
lists AS (SELECT doc_id, list(q) AS qs, count(*) AS n FROM gone GROUP BY doc_id)
SELECT doc_id, CAST(len(w) AS BIGINT) AS n_words, coalesce(n, 0) AS n_removed,
       sha256(array_to_string(CASE WHEN n IS NULL THEN w ELSE list_filter(w, lambda x, i: NOT list_contains(qs, i)) END, ' ')) AS kept_sha256
FROM words LEFT JOIN lists USING (doc_id)
"""
