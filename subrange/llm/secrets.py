"""Secret scan with structural confirmation.

Base kinds are plain patterns (assignments, access key ids, long hex runs). On top, runs of
base64 or hex are decoded and reported only if their bytes parse as a whole: DER structures
whose nested lengths add up and which hold a key's leading fields (``der``), OpenSSH
private keys and public keys in their length-prefixed form (``ssh``), PEM blocks with such
a body (``pem``), and signed tokens whose header is JSON that names an algorithm (``jwt``).

Spans are in code points, end exclusive. A null or empty text has none; very long runs are
decoded whole. Rows are independent, so repeated rows get equal results.
"""

from __future__ import annotations

import base64
import binascii
import hashlib
import json
import re

import pyarrow as pa
from pyspark.sql import DataFrame

from subrange.llm import common as C

KINDS = ("assign", "access", "hex", "der", "ssh", "pem", "jwt")
ASSIGN = re.compile(r"""(password|passwd|secret|token|api_?key)["']?\x20*[:=]\x20*["']?([A-Za-z0-9+/_.=-]+)""", re.A | re.I)
WORDS = ("password", "passwd", "secret", "token", "apikey", "api_key")
ACCESS = re.compile(r"AKIA[A-Z0-9]+")
HEX = re.compile(r"[0-9a-f]{24,}")
RUN = re.compile(r"[A-Za-z0-9+/_-]{40,}={0,2}")
TOKEN = re.compile(r"eyJ[A-Za-z0-9_-]+\.[A-Za-z0-9_-]+\.[A-Za-z0-9_-]*")
PEM = re.compile(r"-----BEGIN ([A-Z0-9 ]+)-----([A-Za-z0-9+/=\s]+)-----END \1-----")


def from_base64(s: str) -> bytes | None:
    """Bytes of standard or URL-safe base64, padded or not; None if it isn't any."""
    s = s.rstrip("=").replace("-", "+").replace("_", "/")
    try:
        return base64.b64decode(s + "=" * (-len(s) % 4), validate=True)
    except (binascii.Error, ValueError):
        return None


def der_element(b: bytes, at: int, end: int) -> tuple[int, int, int] | None:
    """(tag, start of content, end of content) of the element at ``at``, if it fits before ``end``."""
    if at + 2 > end:
        return None
    tag, n = b[at], b[at + 1]
    at += 2
    if n & 0x80:
        size = n & 0x7F
        if not 1 <= size <= 4 or at + size > end or b[at] == 0:
            return None
        n = int.from_bytes(b[at : at + size], "big")
        at += size
        if n < 0x80:
            return None
    return (tag, at, at + n) if at + n <= end else None


def der_tags(b: bytes, at: int, end: int, depth: int = 0) -> list | None:
    """Tags of the elements that fill [at, end) exactly, constructed ones with theirs; else None."""
    out = []
    while at < end:
        x = der_element(b, at, end)
        if x is None or depth > 12:
            return None
        tag, start, stop = x
        inner = der_tags(b, start, stop, depth + 1) if tag & 0x20 else []
        if inner is None:
            return None
        out.append((tag, inner, stop - start))
        at = stop
    return out


def is_der_key(b: bytes) -> bool:
    """One sequence, filled exactly, that starts as private or public keys and certificates do."""
    if len(b) < 24 or b[0] != 0x30:
        return False
    tags = der_tags(b, 0, len(b))
    if not tags or len(tags) != 1 or len(tags[0][1]) < 2:
        return False
    (t1, in1, n1), (t2, in2, n2) = tags[0][1][:2]
    number, sequence = 0x02, 0x30
    if t1 == number and n1 == 1:  # a version, then a modulus, an algorithm or a private value
        return t2 in (number, 0x04) and n2 >= 8 or t2 == sequence and bool(in2) and in2[0][0] == 0x06
    if t1 == number:  # modulus and exponent
        return t2 == number and n1 >= 16
    return t1 == sequence and bool(in1) and (in1[0][0] == 0x06 and (t2 == 0x03 or t2 == 0x04 and n2 >= 16 and len(tags[0][1]) == 2) or t2 == sequence and len(tags[0][1]) == 3)


def strings(b: bytes, at: int, count: int | None) -> tuple[list[bytes], int] | None:
    """(strings, end) of ``count`` strings with their lengths before them, or of all up to the end
    exactly; None where a length doesn't fit."""
    out: list[bytes] = []
    while at < len(b) if count is None else len(out) < count:
        n = int.from_bytes(b[at : at + 4], "big")
        if at + 4 + n > len(b):
            return None
        out.append(b[at + 4 : at + 4 + n])
        at += 4 + n
    return out, at


def is_ssh_key(b: bytes) -> bool:
    """OpenSSH's private key form, or a public key: strings with lengths before them, to the end."""
    magic = b"openssh-key-v1\0"
    if b.startswith(magic):
        head = strings(b, len(magic), 3)  # cipher, key derivation and its options
        if head is None or head[1] + 4 > len(b):
            return False
        keys = int.from_bytes(b[head[1] : head[1] + 4], "big")
        if not 1 <= keys <= 64:
            return False
        rest = strings(b, head[1] + 4, keys + 1)  # the public keys, then the private part
        return rest is not None and bool(rest[0][-1]) and all(strings(x, 0, 2) for x in rest[0][:-1]) and not b[rest[1] :].strip(b"\0")
    parts = strings(b, 0, None)
    return parts is not None and len(parts[0]) >= 2 and bool(re.fullmatch(rb"(ssh|ecdsa|sk)-[a-z0-9@.-]+", parts[0][0]))


def confirmed(run: str) -> str | None:
    """The kind that a base64 or hex run decodes to."""
    bare = run.rstrip("=")
    forms = []
    if bare[:2].lower() in ("30", "00", "6f") and len(bare) % 2 == 0 and re.fullmatch(r"[0-9a-fA-F]+", bare):
        forms.append(bytes.fromhex(bare))
    if bare[0] in "MAb" and (b := from_base64(run)) is not None:
        forms.append(b)
    for b in forms:
        if is_der_key(b):
            return "der"
        if is_ssh_key(b):
            return "ssh"
    return None


def is_signed_token(token: str) -> bool:
    head, body, _ = token.split(".")
    try:
        header = json.loads(from_base64(head) or b"")
        json.loads(from_base64(body) or b"") if header.get("enc") is None else None
    except (ValueError, AttributeError, UnicodeDecodeError, RecursionError):
        return False
    return isinstance(header, dict) and isinstance(header.get("alg"), str)


def scan(text: str) -> tuple[list[tuple[int, int, int]], list[tuple[int, int, int]]]:
    """(base spans, added spans), each (start, number of the kind, end)."""
    base, more = [], []
    low = text.lower()
    if any(w in low for w in WORDS):
        base += [(m.start(), 0, m.end()) for m in ASSIGN.finditer(text) if len(m[2]) >= 6]
    if "AKIA" in text:
        base += [(m.start(), 1, m.end()) for m in ACCESS.finditer(text) if m.end() - m.start() >= 20]
    base += [(m.start(), 2, m.end()) for m in HEX.finditer(text)]
    for m in RUN.finditer(text):
        if kind := confirmed(m[0]):
            more.append((m.start(), KINDS.index(kind), m.end()))
    if "-----BEGIN" in text:
        for m in PEM.finditer(text):
            b = from_base64("".join(m[2].split()))
            if b is not None and (is_der_key(b) or is_ssh_key(b)):
                more.append((m.start(), KINDS.index("pem"), m.end()))
    if "eyJ" in text:
        more += [(m.start(), KINDS.index("jwt"), m.end()) for m in TOKEN.finditer(text) if is_signed_token(m[0])]
    return sorted(base), sorted(more)


def listed(spans: list[tuple[int, int, int]]) -> str:
    return ",".join(f"{KINDS[k]}:{a}:{b}" for a, k, b in sorted(spans))


ADDED = {"n_assign": "long", "n_access": "long", "n_hex": "long", "base_sha256": "string", "spans": "string"}


def _results(batch: pa.RecordBatch) -> dict[str, pa.Array]:
    out: dict[str, list] = {k: [] for k in ADDED}
    for _, raw in C.rows_of(batch):
        base, more = scan(raw.decode("utf-8", "replace"))
        for k, name in enumerate(("n_assign", "n_access", "n_hex")):
            out[name].append(sum(x[1] == k for x in base))
        out["base_sha256"].append(hashlib.sha256(listed(base).encode()).hexdigest())
        out["spans"].append(listed(base + more))
    return {k: pa.array(v, pa.int64() if k[1] == "_" else pa.string()) for k, v in out.items()}


def scan_secrets(docs: DataFrame) -> DataFrame:
    """``docs`` with counts of the base kinds, the digest of the base spans and all spans as
    ``kind:start:end`` in order; columns of these names give way."""
    return C.mapped(docs, _results, ADDED)
