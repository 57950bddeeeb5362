import base64
import hashlib
import json
import random
import re
import struct

from arrivalcast.llm import secretscan


def der(tag, body):
    n = len(body)
    return bytes([tag]) + (bytes([n]) if n < 128 else bytes([0x80 + len(x := n.to_bytes((n.bit_length() + 7) // 8, "big"))]) + x) + body


INT = lambda n: der(2, n.to_bytes(n.bit_length() // 8 + 1, "big"))
PKCS1 = der(0x30, b"".join(INT(x) for x in [0, *[2**200 + 7 * k for k in range(8)]]))
PKCS8 = der(0x30, INT(0) + der(0x30, der(6, b"\x2a\x86\x48") + der(5, b"")) + der(4, PKCS1))
SSH = b"".join(struct.pack(">I", len(x)) + x for x in (b"ssh-rsa", b"\1\0\1", b"\0" + bytes(range(1, 130))))
TOKEN = ".".join(base64.urlsafe_b64encode(x).decode().rstrip("=") for x in (json.dumps({"alg": "HS256"}).encode(), json.dumps({"sub": 1}).encode(), b"x" * 32))


def plain(text):
    """Base spans by the patterns as they are stated."""
    out = []
    for m in re.finditer(r"""(password|passwd|secret|token|api_?key)["']?\x20*[:=]\x20*["']?([A-Za-z0-9+/_.=-]+)""", text, re.I | re.A):
        out += [(m.start(), 0, m.end())] if len(m[2]) >= 6 else []
    out += [(m.start(), 1, m.end()) for m in re.finditer(r"AKIA[A-Z0-9]+", text) if len(m[0]) >= 20]
    out += [(m.start(), 2, m.end()) for m in re.finditer(r"[0-9a-f]+", text) if len(m[0]) >= 24]
    return [(a, secretscan.KINDS[k], b) for a, k, b in sorted(out)]


def test_base_spans_match_the_patterns():
    rng = random.Random(5)
    bits = ["password", "TOKEN", "api_key", "ApiKey", "secret", "ſecret", "=", ": ", "'", '"', " ", "AKIA", "AKIAAKIA", "ABCDEFGH12345678", "0123456789abcdef", "fe", "x", "K", "é", "-", "AKIA" + "Z" * 16]
    for _ in range(3000):
        text = "".join(rng.choice(bits) for _ in range(rng.randrange(12)))
        assert [s for s in secretscan.spans(text) if s[1] in secretscan.BASE] == plain(text), text


def test_structures():
    b64 = lambda x: base64.b64encode(x).decode()
    assert secretscan.confirm(b64(PKCS1)) == secretscan.confirm(b64(PKCS8)) == secretscan.confirm(PKCS1.hex()) == "der"
    assert secretscan.confirm(b64(SSH)) == "ssh"
    assert secretscan.confirm(b64(PKCS1[:-1])) is None and secretscan.confirm(b64(SSH[:-1])) is None
    assert secretscan.confirm(b64(bytes(range(100)))) is None and secretscan.confirm("thequickbrownfoxjumpsoverthelazydogs") is None
    armoured = "x\n-----BEGIN PRIVATE KEY-----\n" + "\n".join(re.findall(".{1,64}", b64(PKCS8))) + "\n-----END PRIVATE KEY-----\n"
    assert [(k, armoured[a:b][:10]) for a, k, b in secretscan.spans(armoured)] == [("der", "-----BEGIN")]
    assert ("signed" in [k for _, k, _ in secretscan.spans(f"see {TOKEN} here")]) and not secretscan.spans("see eyJhbGci.eyJub25l.abc here")


def test_report(spark):
    text = f"é token = {TOKEN}"
    rows = spark.createDataFrame([(1, text, "x"), (None, None, "x"), (2, "", "x"), (2, "a " * 100_000, "x")], "doc_id long, text string, spans string")
    got = {str(r.doc_id): r for r in secretscan.report(rows).collect()}
    assert got["1"].n_assign == 1 and got["1"].n_signed == 1
    assert got["1"].spans == f"assign:2:{len(text)},signed:10:{len(text)}"
    assert got["1"].base_sha256 == hashlib.sha256(f"assign:2:{len(text)}".encode()).hexdigest()
    assert got["None"].spans == "" and got["None"].base_sha256 == hashlib.sha256(b"").hexdigest()
    assert secretscan.report(rows.limit(0)).count() == 0


def test_deeply_nested_header_is_no_token(spark):
    b64 = lambda x: base64.urlsafe_b64encode(x).decode().rstrip("=")
    deep = b64(b'{"alg": ' + b"[" * 20_000 + b"]" * 20_000 + b"}")
    rows = spark.createDataFrame([(1, f"see {deep}.{b64(b'{}')}.{'x' * 40}"), (2, "password=hunter22")], "doc_id long, text string")
    got = {r.doc_id: r for r in secretscan.report(rows).collect()}
    assert (got[1].n_signed, got[2].n_assign) == (0, 1)


def test_many_armoured_keys_take_linear_time():
    key = "-----BEGIN PRIVATE KEY-----\n" + base64.b64encode(PKCS8).decode() + "\n-----END PRIVATE KEY-----\n"
    assert [k for _, k, _ in secretscan.spans(key * 300)] == ["der"] * 300
