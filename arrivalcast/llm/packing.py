"""Token ids packed into fixed-length rows by best-fit decreasing.

Each text is encoded with a public byte-level vocabulary and closed by an end-of-text
id. Texts longer than a row are cut into pieces without loss. Pieces are dealt to
shards of bounded size by a hash of the row, so shards don't depend on how the input
files are split, or by their place where the input has an order. Rows that repeat one
another beyond the size of a shard are counted and dealt by number. Inside a shard
pieces go, longest first, to the fullest row that still has room; a segment tree over
remaining capacities finds that row.
"""

from __future__ import annotations

import re

import numpy as np
from pyspark.sql import Column, DataFrame, Window
from pyspark.sql import functions as F

from .shared import saved, unfolded

VOCABULARY = "/opt/tokenizers/byte_bpe_50k.tiktoken"
#: Fixed value: the vocabulary's pattern of pieces.
PATTERN = r"""'s|'t|'re|'ve|'m|'ll|'d| ?\p{L}+| ?\p{N}+| ?[^\s\p{L}\p{N}]+|\s+(?!\S)|\s+"""
#: Unicode white space in runs that the tokenizer's search for pieces can't hold on its stack.
BLANKS = re.compile("[\t-\r \x85\xa0\u1680\u2000-\u200a\u2028\u2029\u202f\u205f\u3000]{10000,}")
END_OF_TEXT = 50256
#: Bytes that a row weighs beyond its text when shards are sized.
ROW_BYTES = 16
SEQUENCE = 2048
SCHEMA = "shard int, row int, n_tokens int, input_ids binary, cu_seqlens array<int>, position_resets array<int>, doc_ids array<long>, parts array<int>"
_encoders: dict = {}


def encoder(path: str):
    """The encoder of a vocabulary file, built once in each process."""
    if path not in _encoders:
        import base64

        import tiktoken

        with open(path, "rb") as lines:
            ranks = {base64.b64decode(a): int(b) for a, b in map(bytes.split, lines)}
        _encoders[path] = tiktoken.Encoding("own", pat_str=PATTERN, mergeable_ranks=ranks, special_tokens={})
    return _encoders[path]


def encoded(encoding, text: str) -> np.ndarray:
    """Token ids of a whole text.

    A long run of blanks is a piece of its own, without its last blank if a word follows; it is cut
    out there and encoded as one piece, which gives the ids of the text as a whole.
    """
    parts, at = [], 0
    for m in BLANKS.finditer(text):
        stop = m.end() - (m.end() < len(text))
        parts += [encoding.encode_to_numpy(text[at : m.start()], disallowed_special=()), np.array(encoding._encode_single_piece(text[m.start() : stop]), np.uint32)]
        at = stop
    return np.concatenate([*parts, encoding.encode_to_numpy(text[at:], disallowed_special=())])


class CapacityTree:
    """Counts of open rows by remaining capacity, as a complete binary tree over capacities."""

    def __init__(self, most: int):
        self.leaves = 1 << most.bit_length()
        self.count = [0] * (2 * self.leaves)

    def add(self, capacity: int, by: int) -> None:
        at = capacity + self.leaves
        while at:
            self.count[at] += by
            at >>= 1

    def at_least(self, size: int) -> int:
        """Smallest capacity of at least ``size`` that some row has, or -1."""
        at = size + self.leaves
        if self.count[at]:
            return size
        while at > 1:  # climb to a subtree on the right that has rows
            if not at & 1 and self.count[at + 1]:
                at += 1
                break
            at >>= 1
        else:
            return -1
        while at < self.leaves:
            at = 2 * at if self.count[2 * at] else 2 * at + 1
        return at - self.leaves


def best_fit(sizes: list[int], capacity: int) -> list[list[int]]:
    """Rows, each a list of indices of ``sizes`` (all within 1 .. capacity)."""
    tree, rows, open_rows = CapacityTree(capacity), [], {}
    for i in sorted(range(len(sizes)), key=lambda k: -sizes[k]):
        size = sizes[i]
        room = tree.at_least(size)
        if room < 0:
            room, row = capacity, len(rows)
            rows.append([])
        else:
            row = open_rows[room].pop()
            tree.add(room, -1)
        rows[row].append(i)
        if room - size:
            open_rows.setdefault(room - size, []).append(row)
            tree.add(room - size, 1)
    return rows


def _encode(vocabulary: str, end: int, sequence: int, width: str):
    def run(batches):
        import pyarrow as pa

        from .words import chunks

        encoding, last = encoder(vocabulary), np.array([end], width)
        for batch in chunks(batches, "text"):
            shard, ident, part, ids = [], [], [], []
            for s, i, text in zip(*(batch.column(c).to_pylist() for c in ("shard", "doc_id", "text"))):
                tokens = np.concatenate([encoded(encoding, text or "").astype(width), last])
                for k in range(0, len(tokens), sequence):
                    shard.append(s)
                    ident.append(i)
                    part.append(k // sequence)
                    ids.append(tokens[k : k + sequence].tobytes())
            yield pa.RecordBatch.from_arrays([pa.array(shard, pa.int32()), pa.array(ident, pa.int64()), pa.array(part, pa.int32()), pa.array(ids, pa.binary())], ["shard", "doc_id", "part", "ids"])

    return run


def _pack(sequence: int, pad: int, width: str):
    def run(table):
        import pyarrow as pa

        table = table.sort_by([("doc_id", "ascending"), ("part", "ascending"), ("ids", "ascending")])
        ident, part, ids = (table.column(c).to_pylist() for c in ("doc_id", "part", "ids"))
        size = np.dtype(width).itemsize
        rows = best_fit([len(x) // size for x in ids], sequence)
        filler = np.full(sequence, pad, width).tobytes()
        out = {n: [] for n in ("input_ids", "n_tokens", "cu_seqlens", "position_resets", "doc_ids", "parts")}
        for row in rows:
            body = b"".join(ids[k] for k in row)
            cuts = np.concatenate([[0], np.cumsum([len(ids[k]) // size for k in row])]).tolist()
            out["input_ids"].append(body + filler[len(body) :])
            out["n_tokens"].append(cuts[-1])
            out["cu_seqlens"].append(cuts)
            out["position_resets"].append(cuts[:-1])
            out["doc_ids"].append([ident[k] for k in row])
            out["parts"].append([part[k] for k in row])
        n = len(rows)
        shard = table.column("shard")[0].as_py() if n else 0
        i32 = pa.int32()
        return pa.table(
            [pa.array([shard] * n, i32), pa.array(range(n), i32), pa.array(out["n_tokens"], i32), pa.array(out["input_ids"], pa.binary()), pa.array(out["cu_seqlens"], pa.list_(i32)), pa.array(out["position_resets"], pa.list_(i32)), pa.array(out["doc_ids"], pa.list_(pa.int64())), pa.array(out["parts"], pa.list_(i32))],
            names=["shard", "row", "n_tokens", "input_ids", "cu_seqlens", "position_resets", "doc_ids", "parts"],
        )

    return run


def weight_of(text: Column) -> Column:
    """Bytes by which a row counts when shards are sized."""
    return F.coalesce(F.octet_length(text).cast("long"), F.lit(0)) + ROW_BYTES


def by_hash(docs: DataFrame, shard_bytes: int) -> DataFrame:
    """``docs`` (doc_id, text) with the number of its shard, by a hash of the row.

    Rows of one hash that together outweigh a shard are the same row over and over: they are counted,
    which takes place before the shuffle, and each is dealt by the hash and its number.
    """
    rows = docs.select(F.col("doc_id").cast("long").alias("doc_id"), "text").withColumn("hash", F.xxhash64("doc_id", "text"))
    sizes = rows.groupBy("hash").agg(F.sum(weight_of(F.col("text"))).alias("bytes"), F.count(F.lit(1)).alias("n"))
    total = sizes.agg(F.sum("bytes").alias("bytes"), F.max("bytes").alias("most"), F.max("n").alias("n")).first()
    shards = max(1, -(-(total.bytes or 0) // shard_bytes))
    place = lambda h: F.pmod(h, F.lit(shards)).cast("int").alias("shard")
    if (total.most or 0) <= shard_bytes or total.n == 1:
        return rows.select(place(F.col("hash")), "doc_id", "text")
    hot = saved(sizes.where((F.col("bytes") > shard_bytes) & (F.col("n") > 1)).select("hash"), "hot")
    cold = rows.join(hot, "hash", "left_anti").select(place(F.col("hash")), "doc_id", "text")
    again = unfolded(rows.join(hot, "hash", "left_semi").groupBy("hash", "doc_id", "text").agg(F.count(F.lit(1)).alias("n")), "n", total.n)
    return cold.unionByName(again.select(place(F.xxhash64("hash", "i")), "doc_id", "text"))


def in_order(docs: DataFrame, shard_bytes: int, block: int = 32) -> DataFrame:
    """``docs`` (doc_id, text), written in order and read from Parquet, with the number of its shard.

    Files are in order by name, as Spark writes them, and rows by place. Shards are consecutive
    runs of blocks of ``block`` rows, so they hold about ``shard_bytes`` of text, and only
    one row for each block takes part in the running sums.
    """
    at = [F.col("_metadata.file_name").alias("file"), F.floor(F.col("_metadata.row_index") / block).alias("block")]
    sizes = saved(docs.select(*at, weight_of(F.col("text")).alias("bytes")).groupBy("file", "block").agg(F.sum("bytes").alias("bytes")), "blocks")
    before = lambda w: F.coalesce(F.sum("bytes").over(w.rowsBetween(Window.unboundedPreceding, -1)), F.lit(0))
    files = sizes.groupBy("file").agg(F.sum("bytes").alias("bytes")).select("file", before(Window.orderBy("file")).alias("start"))
    within = sizes.select("file", "block", before(Window.partitionBy("file").orderBy("block")).alias("within"))
    shards = saved(within.join(files, "file").select("file", "block", F.floor((F.col("start") + F.col("within")) / shard_bytes).cast("int").alias("shard")), "shards")
    return docs.select(*at, F.col("doc_id").cast("long").alias("doc_id"), "text").join(shards, ["file", "block"]).select("shard", "doc_id", "text")


def pack(docs: DataFrame, sequence: int = SEQUENCE, vocabulary: str = VOCABULARY, end: int = END_OF_TEXT, shard_bytes: int = 4_000_000, ordered: bool = False) -> DataFrame:
    """Rows of ``sequence`` token ids over all texts of ``docs`` (doc_id, text).

    ``input_ids``: little-endian uint16 (uint32 if ``end`` needs it), padded with ``end`` behind
    ``n_tokens``; ``cu_seqlens``: cumulative segment lengths from 0; ``position_resets``: where the
    position counts from 0 again; ``doc_ids`` and ``parts``: document and piece of each segment.
    Null counts as empty, and an empty text is one end id. Very long texts, and long runs of blanks in
    them, are encoded whole. Rows with a null or repeated doc_id, and rows that repeat, are packed
    one by one; equally long pieces go by id and piece. An empty table gives no rows. Further
    columns are ignored.

    ``ordered``: ``docs`` is read from Parquet files that were written in order; shards are then
    consecutive ranges of it (``in_order``) and ``shard`` follows that order.
    """
    width = "<u2" if end < 1 << 16 else "<u4"
    if ordered:
        rows = in_order(docs, shard_bytes)
    else:
        rows = by_hash(docs, shard_bytes)
    pieces = rows.mapInArrow(_encode(vocabulary, end, sequence, width), "shard int, doc_id long, part int, ids binary")
    return pieces.groupBy("shard").applyInArrow(_pack(sequence, end, width), SCHEMA)


def unpack(packed: DataFrame, vocabulary: str = VOCABULARY, end: int = END_OF_TEXT) -> DataFrame:
    """The texts again: (doc_id, text) from the rows of ``pack``, pieces joined in order (ids must be unique)."""
    width = "<u2" if end < 1 << 16 else "<u4"

    def cut(batches):
        import pyarrow as pa

        for batch in batches:
            found = []
            for body, cuts, ids, parts in zip(*(batch.column(c).to_pylist() for c in ("input_ids", "cu_seqlens", "doc_ids", "parts"))):
                tokens = np.frombuffer(body, width)
                found += [(i, p, tokens[a:b].tobytes()) for i, p, a, b in zip(ids, parts, cuts, cuts[1:])]
            i, p, t = zip(*found) if found else ((), (), ())
            yield pa.RecordBatch.from_arrays([pa.array(i, pa.int64()), pa.array(p, pa.int32()), pa.array(t, pa.binary())], ["doc_id", "part", "ids"])

    def decode(batches):
        import pyarrow as pa

        for batch in batches:
            texts = [encoder(vocabulary).decode(np.frombuffer(b"".join(x), width)[:-1].tolist()) for x in batch.column("ids").to_pylist()]
            yield pa.RecordBatch.from_arrays([batch.column("doc_id"), pa.array(texts, pa.string())], ["doc_id", "text"])

    pieces = packed.mapInArrow(cut, "doc_id long, part int, ids binary")
    whole = pieces.groupBy("doc_id").agg(F.transform(F.array_sort(F.collect_list(F.struct("part", "ids"))), lambda x: x["ids"]).alias("ids"))
    return whole.mapInArrow(decode, "doc_id long, text string")
