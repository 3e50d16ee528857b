"""Secret scans with structural confirmation.

Three surface patterns (assignments, access ids, long hex runs) give candidates. A second pass
decodes candidates and reports only what holds together: DER and SSH key encodings whose nested
lengths add up at any depth (from PEM bodies, bare base64, wrapped or glued to other characters, or
hex), PEM bodies whose headers name a cipher and that are whole blocks of it, and signed tokens whose
header decodes to a JSON object that names an algorithm. Nothing is reported on looks alone by the
second pass, and no length is capped: a text costs time and memory in proportion to it.

Null and empty texts have no spans. Rows are judged one by one: ties, repeats and extra columns
change nothing (an older ``secret_spans`` is replaced), rows with a null id are kept, an empty table
gives an empty result.
"""

from __future__ import annotations

import base64
import binascii
import hashlib
import json
import re

import numpy as np
import pyarrow as pa
from pyspark.sql import DataFrame
from pyspark.sql import functions as F

from .runtime import lean, with_field

# The surface patterns and their least lengths.
ASSIGN = re.compile(r"""(?i:(password|passwd|secret|token|api_?key))["']?\x20*[:=]\x20*["']?([A-Za-z0-9+/_.=-]+)""", re.ASCII)
ACCESS = re.compile(r"AKIA[A-Z0-9]+")
HEX = re.compile(r"[0-9a-f]{24,}")
ASSIGN_LEAST, ACCESS_LEAST = 6, 20

MARK = re.compile(r"-----(BEGIN|END) ([A-Z0-9 ]*)-----")
HEADER = re.compile(r"[A-Za-z0-9-]+:.*")
CIPHER = re.compile(r"DEK-Info:\s*[A-Z0-9-]+,([0-9A-Fa-f]+)")
SIGNED = re.compile(r"eyJ[A-Za-z0-9_-]{8,}\.[A-Za-z0-9_-]{4,}\.[A-Za-z0-9_-]*")
BASE64 = re.compile(r"[A-Za-z0-9+/]{40,}(?:\r?\n[ \t]*[A-Za-z0-9+/]+)*={0,2}")
HEX_ANY = re.compile(r"[0-9A-Fa-f]{48,}")
KINDS = ("assign", "access", "hex", "pem", "signed", "base64", "hexkey")
# Key kinds with the fields after the name of a public key, and of a private one (a comment included).
PUBLIC = {b"ssh-rsa": 2, b"ssh-ed25519": 1, b"ssh-dss": 4, b"ecdsa-sha2-nistp256": 2, b"ecdsa-sha2-nistp384": 2, b"ecdsa-sha2-nistp521": 2}
PRIVATE = {b"ssh-rsa": 7, b"ssh-ed25519": 3, b"ssh-dss": 6, b"ecdsa-sha2-nistp256": 4, b"ecdsa-sha2-nistp384": 4, b"ecdsa-sha2-nistp521": 4}
CONTAINER = b"openssh-key-v1\0"
STARTS = re.compile(rb"(?=\x30|\0\0\0|openssh-key-v1\0)")
#: Least bytes of a key, and of one that does not fill the run it stands in.
KEY_LEAST, INNER_LEAST = 24, 40


def der_element(data: bytes, at: int, end: int) -> tuple[int, int, int] | None:
    """Tag, content start and content end of the DER element at ``at``, or nothing if it does not fit before ``end``."""
    if at + 2 > end or not data[at]:
        return None
    tag, at = data[at], at + 1
    if tag & 0x1F == 0x1F:  # a tag of several bytes
        while at < end and data[at] & 0x80:
            at += 1
        at += 1
        if at >= end:
            return None
    size, at = data[at], at + 1
    if size >= 0x80:
        n = size & 0x7F
        if not 1 <= n <= 8 or at + n > end or data[at] == 0:
            return None
        size, at = int.from_bytes(data[at : at + n], "big"), at + n
        if size < 0x80:
            return None
    return (tag, at, at + size) if at + size <= end else None


def der_ok(data: bytes, at: int = 0, end: int | None = None) -> bool:
    """Whether the bytes are DER elements whose lengths, nested ones at any depth included, fill them exactly."""
    ends = [len(data) if end is None else end]
    if at == ends[0]:
        return False
    while ends:
        if at == ends[-1]:
            ends.pop()
            continue
        got = der_element(data, at, ends[-1])
        if got is None:
            return False
        tag, at, stop = got
        if tag & 0x20:
            ends.append(stop)
        else:
            at = stop
    return True


def key_der(data: bytes, at: int = 0) -> int:
    """End of the key that starts at ``at``: a DER SEQUENCE that begins with an INTEGER or SEQUENCE and whose lengths all fit; 0: none."""
    got = der_element(data, at, len(data)) if data[at : at + 1] == b"\x30" else None
    if got is None or got[2] - at < KEY_LEAST or data[got[1]] not in (0x02, 0x30):
        return 0
    return got[2] if der_ok(data, at, got[2]) else 0


def ssh_field(data: bytes, at: int) -> tuple[bytes, int] | None:
    """The length-prefixed field at ``at`` and where it ends."""
    if at + 4 > len(data):
        return None
    end = at + 4 + int.from_bytes(data[at : at + 4], "big")
    return (data[at + 4 : end], end) if end <= len(data) else None


def ssh_fields(data: bytes, at: int, n: int) -> tuple[list[bytes], int] | None:
    out = []
    for _ in range(n):
        got = ssh_field(data, at)
        if got is None:
            return None
        out.append(got[0])
        at = got[1]
    return out, at


def ssh_public(data: bytes, at: int = 0) -> int:
    """End of the public key at ``at``: its name and as many fields as its kind has; 0: none."""
    name = ssh_field(data, at)
    got = ssh_fields(data, name[1], PUBLIC[name[0]]) if name and name[0] in PUBLIC else None
    return got[1] if got and all(got[0]) else 0


def ssh_container(data: bytes, at: int = 0) -> int:
    """End of the private key container at ``at``: every length, count, check number, key and padding byte in it has to fit; 0: none."""
    if not data.startswith(CONTAINER, at) or (head := ssh_fields(data, at + len(CONTAINER), 3)) is None:
        return 0
    (cipher, kdf, options), at = head
    if kdf != b"none" and ((salt := ssh_field(options, 0)) is None or salt[1] + 4 != len(options)):
        return 0
    n, at = int.from_bytes(data[at : at + 4], "big"), at + 4
    if not 1 <= n <= len(data) or (keys := ssh_fields(data, at, n)) is None or any(ssh_public(k) != len(k) for k in keys[0]):
        return 0
    got = ssh_field(data, keys[1])
    if got is None or not got[0] or len(got[0]) % 8:
        return 0
    if cipher == b"none":
        secret, place = got[0], 8
        if secret[:4] != secret[4:8]:
            return 0
        for _ in range(n):
            name = ssh_field(secret, place)
            rest = ssh_fields(secret, name[1], PRIVATE[name[0]]) if name and name[0] in PRIVATE else None
            if rest is None:
                return 0
            place = rest[1]
        if any(x != i & 0xFF for i, x in enumerate(secret[place:], 1)):
            return 0
    return got[1]


def key_ssh(data: bytes, at: int = 0) -> int:
    return ssh_container(data, at) or ssh_public(data, at)


def decoded(text: str, url: bool = False) -> bytes | None:
    text = "".join(text.split())
    body = text.rstrip("=")
    if len(body) % 4 == 1:
        return None
    try:
        return base64.b64decode(body + "=" * (-len(body) % 4), b"-_" if url else None, validate=True)
    except (binascii.Error, ValueError):
        return None


def is_key(data: bytes | None) -> bool:
    """Whether a key fills the bytes."""
    return bool(data) and len(data) in (key_der(data), key_ssh(data))


def signed_header(text: str) -> bool:
    """Whether the first part decodes to a JSON object that names an algorithm."""
    raw = decoded(text.split(".", 1)[0], url=True)
    try:
        head = json.loads(raw) if raw else None
    except (ValueError, UnicodeDecodeError, RecursionError):
        return False
    return isinstance(head, dict) and isinstance(head.get("alg"), str)


def pem_body(body: str) -> bool:
    """Whether what stands between the marks is a key; with headers that name a cipher, whole blocks after its first vector."""
    lines = body.replace("\\r", "").replace("\\n", "\n").strip().splitlines()
    n = 0
    while n < len(lines) and HEADER.fullmatch(lines[n].strip()):
        n += 1
    data = decoded("".join(lines[n:]))
    cipher = [m for line in lines[:n] if (m := CIPHER.match(line.strip()))]
    if cipher:
        block = len(cipher[0][1]) // 2
        return bool(data) and block in (8, 16) and len(data) % block == 0
    return is_key(data)


def pems(text: str):
    """Spans of marked keys: a BEGIN and, as the next mark, the END of the same label. One pass, whatever their length."""
    begin = None
    for m in MARK.finditer(text):
        if m[1] == "BEGIN":
            begin = m
        else:
            if begin and begin[2] == m[2] and pem_body(text[begin.end() : m.start()]):
                yield begin.start(), m.end()
            begin = None


def keys_in(data: bytes, step: int):
    """Keys (start, end) in the bytes, none within another; they start at multiples of ``step`` bytes."""
    done = 0
    for m in STARTS.finditer(data):
        at = m.start()
        if at < done or at % step:
            continue
        end = key_der(data, at) or key_ssh(data, at)
        if end and (end - at >= INNER_LEAST or at == 0 and end == len(data)):
            yield at, end
            done = end


def base64_keys(run: str):
    """Keys (first, last character) in a run of base64 characters, broken into lines or not, however they are glued to others."""
    raw = np.frombuffer(run.encode(), np.uint8)
    where = np.flatnonzero((raw > 32) & (raw != 61))  # neither white space nor padding
    body = raw[where].tobytes()
    for shift in range(4):
        part = body[shift : len(body) - ((len(body) - shift) % 4 == 1)]
        for start, end in keys_in(base64.b64decode(part + b"=" * (-len(part) % 4)), 3):
            last = int(where[shift - (-end * 8 // 6) - 1]) + 1
            while last < len(run) and run[last] == "=":
                last += 1
            yield int(where[shift + start // 3 * 4]), last


def hex_keys(run: str):
    """Keys (first, last character) in a run of hex digits."""
    for shift in range(2):
        part = run[shift : len(run) - (len(run) - shift) % 2]
        for start, end in keys_in(bytes.fromhex(part), 1):
            yield shift + 2 * start, shift + 2 * end


def find(text: str | None) -> list[tuple[str, int, int]]:
    """All spans (kind, start, end), code points, by start and then kind."""
    if not text:
        return []
    out = [("assign", m.start(), m.end()) for m in ASSIGN.finditer(text) if len(m[2]) >= ASSIGN_LEAST]
    if "AKIA" in text:
        out += [("access", m.start(), m.end()) for m in ACCESS.finditer(text) if m.end() - m.start() >= ACCESS_LEAST]
    out += [("hex", m.start(), m.end()) for m in HEX.finditer(text)]
    if "-----BEGIN" in text:
        out += [("pem", a, b) for a, b in pems(text)]
    if "eyJ" in text:
        out += [("signed", m.start(), m.end()) for m in SIGNED.finditer(text) if signed_header(m[0])]
    out += [("base64", m.start() + a, m.start() + b) for m in BASE64.finditer(text) for a, b in base64_keys(m[0])]
    out += [("hexkey", m.start() + a, m.start() + b) for m in HEX_ANY.finditer(text) for a, b in hex_keys(m[0])]
    return sorted(set(out), key=lambda s: (s[1], KINDS.index(s[0]), s[2]))


def joined(spans: list[tuple[str, int, int]]) -> str:
    return ",".join(f"{k}:{a}:{b}" for k, a, b in spans)


def scan(docs: DataFrame, text: str = "text") -> DataFrame:
    """``docs`` with ``secret_spans array<struct<kind,start,end>>`` added (an older column of that name is replaced)."""
    kept = docs.drop("secret_spans")
    schema = with_field(kept, "secret_spans", "array<struct<kind:string,start:int,end:int>>")
    kind = pa.list_(pa.struct([("kind", pa.string()), ("start", pa.int32()), ("end", pa.int32())]))

    def run(batches):
        for b in batches:
            found = [[{"kind": k, "start": s, "end": e} for k, s, e in find(t)] for t in b.column(b.schema.get_field_index(text)).to_pylist()]
            yield pa.RecordBatch.from_arrays([*b.columns, pa.array(found, kind)], names=[*b.schema.names, "secret_spans"])

    return kept.mapInArrow(lean(run), schema)


def redacted(text: str | None) -> str | None:
    """The text with each maximal run of overlapping spans replaced by ``[SECRET]``."""
    if not text or not (spans := find(text)):
        return text
    out, at = [], 0
    for _, start, end in spans:
        if start >= at:
            out += [text[at:start], "[SECRET]"]
        at = max(at, end)
    return "".join([*out, text[at:]])


def redact(docs: DataFrame, text: str = "text") -> DataFrame:
    """``docs`` with secrets in ``text`` replaced; rows and columns stay, ``n_chars`` follows where there is one."""
    schema = docs.schema

    def run(batches):
        for b in batches:
            at = b.schema.get_field_index(text)
            new = [redacted(t) for t in b.column(at).to_pylist()]
            cols = list(b.columns)
            cols[at] = pa.array(new, cols[at].type)
            if (n := b.schema.get_field_index("n_chars")) >= 0:
                cols[n] = pa.array([old if t is None else len(t) for t, old in zip(new, cols[n].to_pylist())], cols[n].type)
            yield pa.RecordBatch.from_arrays(cols, schema=b.schema)

    return docs.mapInArrow(lean(run), schema)


def digest(docs: DataFrame) -> DataFrame:
    """Per document: base counts, hash of the base spans, and all spans as one string."""

    def run(batches):
        for b in batches:
            rows = [[s for s in find(t)] for t in b.column(1).to_pylist()]
            base = [[s for s in r if s[0] in KINDS[:3]] for r in rows]
            yield pa.RecordBatch.from_arrays(
                [b.column(0), *(pa.array([sum(s[0] == k for s in r) for r in base], pa.int64()) for k in KINDS[:3]), pa.array([hashlib.sha256(joined(r).encode()).hexdigest() for r in base]), pa.array([joined(r) for r in rows])],
                names=["doc_id", "n_assign", "n_access", "n_hex", "base_sha256", "spans"],
            )

    return docs.select(F.col("doc_id").cast("long"), F.col("text").cast("string")).mapInArrow(lean(run), "doc_id long, n_assign long, n_access long, n_hex long, base_sha256 string, spans string")
