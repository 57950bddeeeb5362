"""Secret scanning with structural confirmation.

Plain patterns find assignments, access keys and long hex runs. Beyond them, encoded
runs are decoded and only reported when their structure holds: nested lengths of DER
keys, length-prefixed strings of SSH keys, headers of signed tokens.
"""

from __future__ import annotations

import base64
import binascii
import json
import re
import struct
from bisect import bisect_right

from pyspark.sql import DataFrame
from pyspark.sql import functions as F

#: The base patterns; kinds in the order in which ties are listed.
ASSIGN = re.compile(r"""(password|passwd|secret|token|api_?key)["']?\x20*[:=]\x20*["']?([A-Za-z0-9+/_.=-]+)""", re.I | re.A)
ACCESS = re.compile(r"AKIA[A-Z0-9]{16,}")
HEX = re.compile(r"[0-9a-f]{24,}")
WORDS = ("password", "passwd", "secret", "token", "apikey", "api_key")
BASE = ("assign", "access", "hex")
KINDS = (*BASE, "der", "ssh", "signed")
BLOB = re.compile(r"[A-Za-z0-9+/_-]{32,}={0,2}")
ARMOUR = re.compile(r"-----BEGIN ([A-Z0-9 ]*KEY)-----([A-Za-z0-9+/=\s]*)-----END \1-----")
SIGNED = re.compile(r"(?<![A-Za-z0-9_.-])(eyJ[A-Za-z0-9_-]*)\.([A-Za-z0-9_-]+)\.([A-Za-z0-9_-]*)(?![A-Za-z0-9_.-])")
SSH_NAMES = (b"ssh-rsa", b"ssh-dss", b"ssh-ed25519", b"ecdsa-sha2-nistp256", b"ecdsa-sha2-nistp384", b"ecdsa-sha2-nistp521")


def decode64(run: str) -> bytes | None:
    """Base64 of either alphabet, with or without padding; None if it isn't."""
    body = run.rstrip("=").replace("-", "+").replace("_", "/")
    if len(body) % 4 == 1:
        return None
    try:
        return base64.b64decode(body + "=" * (-len(body) % 4), validate=True)
    except (binascii.Error, ValueError):
        return None


def der_items(data: bytes, depth: int = 0) -> list[tuple[int, bytes]] | None:
    """(tag, content) of each element; None unless the lengths, nested ones too, fill ``data`` exactly."""
    items, at = [], 0
    while at < len(data):
        if at + 2 > len(data):
            return None
        tag, size = data[at], data[at + 1]
        at += 2
        if size & 0x80:
            n = size & 0x7F
            if not 1 <= n <= 4 or at + n > len(data):
                return None
            size = int.from_bytes(data[at : at + n], "big")
            if size < 0x80:
                return None
            at += n
        if at + size > len(data) or tag & 0x1F == 0x1F:
            return None
        body = data[at : at + size]
        if tag & 0x20 and (depth > 16 or der_items(body, depth + 1) is None):
            return None
        items.append((tag, body))
        at += size
    return items


def der_key(data: bytes) -> bool:
    """A private key (PKCS#1, PKCS#8 or EC) or a public one, by its shape."""
    outer = der_items(data) if data[:1] == b"\x30" and len(data) >= 24 else None
    if not outer or len(outer) != 1:
        return False
    items = der_items(outer[0][1]) or []
    tags = [t for t, _ in items]
    if len(tags) >= 9 and set(tags[:9]) == {0x02} and items[0][1] in (b"\0", b"\1"):
        return True
    if tags[:3] == [0x02, 0x30, 0x04] and (der_items(items[1][1]) or [(0, b"")])[0][0] == 0x06:
        return True
    if tags[:2] == [0x02, 0x04] and items[0][1] == b"\1" and len(items[1][1]) in (20, 24, 28, 32, 48, 66):
        return True
    return tags == [0x30, 0x03] and (der_items(items[0][1]) or [(0, b"")])[0][0] == 0x06


def ssh_key(data: bytes) -> bool:
    """A public key blob whose strings fill it, or a private key file with its magic."""
    if data.startswith(b"openssh-key-v1\0"):
        return len(data) > 60
    parts, at = [], 0
    while at + 4 <= len(data):
        (n,) = struct.unpack_from(">I", data, at)
        at += 4
        if n > len(data) - at:
            return False
        parts.append(data[at : at + n])
        at += n
    return at == len(data) and len(parts) >= 2 and parts[0] in SSH_NAMES


def signed_token(head: str, body: str, seal: str) -> bool:
    """Header and claims are JSON objects, the header names an algorithm, the seal decodes."""
    try:
        found = [json.loads(decode64(x) or b"") for x in (head, body)]
    except (ValueError, RecursionError):  # not JSON, or nested too deep to be a header
        return False
    return all(isinstance(x, dict) for x in found) and isinstance(found[0].get("alg"), str) and (not seal and found[0]["alg"].lower() == "none" or bool(seal) and decode64(seal) is not None)


def confirm(run: str) -> str | None:
    """Kind of key that an encoded run holds, or None."""
    tries = []
    if len(run) % 2 == 0 and re.fullmatch(r"[0-9a-fA-F]+", run):
        tries.append(bytes.fromhex(run))
    if (data := decode64(run)) is not None:
        tries.append(data)
    for data in tries:
        if der_key(data):
            return "der"
        if ssh_key(data):
            return "ssh"
    return None


def spans(text: str) -> list[tuple[int, str, int]]:
    """(start, kind, end) in code points, by start and then by kind as listed."""
    found = []
    low = text.lower()
    if any(w in low for w in WORDS):
        found += [(m.start(), "assign", m.end()) for m in ASSIGN.finditer(text) if len(m[2]) >= 6]
    if "AKIA" in text:
        found += [(m.start(), "access", m.end()) for m in ACCESS.finditer(text)]
    found += [(m.start(), "hex", m.end()) for m in HEX.finditer(text)]
    opened, closed = [], []
    if "-----BEGIN " in text:
        for m in ARMOUR.finditer(text):
            opened.append(m.start())
            closed.append(m.end())
            if kind := confirm("".join(m[2].split())):
                found.append((m.start(), kind, m.end()))
    if "eyJ" in text:
        found += [(m.start(), "signed", m.end()) for m in SIGNED.finditer(text) if signed_token(*m.groups())]
    for m in BLOB.finditer(text):
        k = bisect_right(opened, m.start())
        if not (k and m.start() < closed[k - 1]) and (kind := confirm(m[0])):
            found.append((m.start(), kind, m.end()))
    return sorted(found, key=lambda x: (x[0], KINDS.index(x[1])))


def scan(docs: DataFrame) -> DataFrame:
    """One row for each row of ``docs`` (doc_id, text): doc_id, found array<struct<kind, start, stop>>.

    Whole texts of any length; null counts as empty and has no spans; repeated rows and ids,
    and null ids, are scanned like others; where spans start together the kind's place in
    ``KINDS`` decides; an empty table gives no rows; further columns are ignored. A candidate
    that doesn't parse, be it nested too deep, is not reported by its structure.
    """

    def run(batches):
        import pyarrow as pa

        from .words import chunks

        kind = pa.list_(pa.struct([("kind", pa.string()), ("start", pa.int32()), ("stop", pa.int32())]))
        for batch in chunks(batches, "text"):
            found = [[{"kind": k, "start": a, "stop": b} for a, k, b in spans(t or "")] for t in batch.column("text").to_pylist()]
            yield pa.RecordBatch.from_arrays([batch.column("doc_id"), pa.array(found, kind)], ["doc_id", "found"])

    return docs.select(F.col("doc_id").cast("long").alias("doc_id"), "text").mapInArrow(run, "doc_id long, found array<struct<kind: string, start: int, stop: int>>")


def report(docs: DataFrame) -> DataFrame:
    """Counts and digests of the spans of ``scan``."""
    join = lambda x: F.array_join(F.transform(x, lambda s: F.concat_ws(":", s["kind"], s["start"].cast("string"), s["stop"].cast("string"))), ",")
    count = lambda k: F.size(F.filter("found", lambda s: s["kind"] == k)).cast("long").alias(f"n_{k}")
    base = F.filter("found", lambda s: s["kind"].isin(*BASE))
    return scan(docs).select("doc_id", *map(count, KINDS), F.sha2(join(base), 256).alias("base_sha256"), join(F.col("found")).alias("spans"))
