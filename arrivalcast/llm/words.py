"""Word splitting and window hashing shared by the text operators (executor side).

Words are maximal runs of characters outside space and the five ASCII controls
from tab to carriage return: six byte values, so cutting works on UTF-8 bytes.
"""

from __future__ import annotations

import numpy as np

SEED = 42
BLANK = np.zeros(256, bool)
BLANK[[9, 10, 11, 12, 13, 32]] = True


class _Powers:
    """Powers of an odd base and of its inverse modulo 2**64, and a random value for each byte."""

    def __init__(self, base: int, seed: int):
        self.base, self.inverse = base, pow(base, -1, 1 << 64)
        self.table = np.random.default_rng(seed).integers(0, 1 << 64, 256, np.uint64, endpoint=False)
        self.up, self.down = np.ones(1, np.uint64), np.ones(1, np.uint64)

    def reach(self, n: int) -> None:
        if len(self.up) < n:
            steps = np.empty(max(n, 2 * len(self.up)), np.uint64)
            for name, base in (("up", self.base), ("down", self.inverse)):
                steps[0], steps[1:] = 1, np.uint64(base)
                setattr(self, name, np.cumprod(steps, dtype=np.uint64))


POWERS = (_Powers(0x5851F42D4C957F2D, 1), _Powers(0x2545F4914F6CDD1D, 2))


class ByteWords:
    """A text's words, joined by single blanks, and the hashes of all runs of k words.

    A hash is a polynomial in the bytes of a run, modulo 2**64. The base is odd, so its
    powers can be inverted and a run's value is a difference of two running sums brought
    to exponent zero. Long texts are hashed in pieces, which bounds the memory.
    """

    PIECE = 1 << 18

    def __init__(self, text: bytes):
        raw = np.frombuffer(text, np.uint8)
        blank = BLANK[raw]
        if len(raw):
            again = blank.copy()
            again[1:] &= blank[:-1]
            if again.any():
                raw, blank = raw[~again], blank[~again]
            if len(raw) and blank[-1]:
                raw, blank = raw[:-1], blank[:-1]
        self.bytes = np.where(blank, np.uint8(32), raw)
        cuts = np.flatnonzero(blank)
        self.n = len(cuts) + 1 if len(raw) else 0
        self.starts = np.concatenate([[0], cuts + 1])
        self.ends = np.concatenate([cuts, [len(raw)]])

    def joined(self) -> bytes:
        return self.bytes.tobytes()

    def _spans(self, starts: np.ndarray, ends: np.ndarray, p: _Powers) -> np.ndarray:
        at = int(starts[0])
        own = self.bytes[at : int(ends[-1])]
        p.reach(len(own) + 1)
        sums = np.zeros(len(own) + 1, np.uint64)
        np.cumsum(p.table[own] * p.down[: len(own)], dtype=np.uint64, out=sums[1:])
        out = (sums[ends - at] - sums[starts - at]) * p.up[starts - at]
        out ^= out >> np.uint64(31)
        return out * np.uint64(0x9E3779B97F4A7C15)

    def hashes(self, size: int, second: bool = False) -> np.ndarray:
        """Unsigned 64-bit values of the ``n - size + 1`` runs (none if there are fewer words)."""
        many = self.n - size + 1
        if many < 1:
            return np.empty(0, np.uint64)
        p, out = POWERS[second], []
        for a in range(0, many, self.PIECE):
            b = min(many, a + self.PIECE)
            out.append(self._spans(self.starts[a:b], self.ends[a + size - 1 : b + size - 1], p))
        return np.concatenate(out)

    def whole(self) -> tuple[int, int]:
        """128 bits for the whole sequence of words."""
        import xxhash

        h = xxhash.xxh3_128_intdigest(self.joined())
        return h & 0xFFFFFFFFFFFFFFFF, h >> 64


def chunks(batches, column: str, most: int = 2_000_000, rows: int = 1000):
    """Slices of Arrow batches holding at most about ``most`` bytes of ``column``, so memory stays bounded."""
    import pyarrow as pa
    import pyarrow.compute as pc

    for batch in batches:
        pa.default_memory_pool().release_unused()
        n = batch.num_rows
        if not n:
            continue
        sizes = pc.fill_null(pc.binary_length(batch.column(column)), 0).to_numpy(zero_copy_only=False).astype(np.int64)
        start, held = 0, 0
        for i in range(n):
            if i > start and (held + sizes[i] > most or i - start >= rows):
                yield batch.slice(start, i - start)
                start, held = i, 0
            held += sizes[i]
        yield batch.slice(start, n - start)


def compressed(batches):
    """Batches with the column ``text`` as ``body``, compressed for a shuffle, last; the others come first as they are."""
    import pyarrow as pa
    import zstandard

    pack = zstandard.ZstdCompressor(level=1).compress
    for batch in chunks(batches, "text"):
        kept = [c for c in batch.schema.names if c != "text"]
        body = pa.array([pack(t or b"") for t in batch.column("text").cast(pa.binary()).to_pylist()], pa.binary())
        yield pa.RecordBatch.from_arrays([*[batch.column(c) for c in kept], body], [*kept, "body"])


def restored(batches):
    """Batches with the text restored, a bounded number of bytes at a time."""
    import zstandard

    unpack = zstandard.ZstdDecompressor().decompress
    for batch in chunks(batches, "body", most=2_000_000, rows=500):
        yield batch, map(unpack, batch.column("body").to_pylist())
