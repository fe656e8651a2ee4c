"""Secret scans with structural confirmation.

Three base patterns are always reported. Base64 and hex candidates are
decoded, and are reported as further kinds only if what they decode to parses
as a key: DER structures whose nested lengths add up (keys under a password
too), key containers with length-prefixed fields, secret key packets, blocks
under a named cipher, or signed tokens whose header is JSON that names an
algorithm.

A vectorised pass over the bytes of a batch finds the few texts in which a
pattern can match at all; regular expressions run on whole texts of those.
"""

from __future__ import annotations

import base64
import binascii
import json
import re

import numpy as np
import pyarrow as pa
from pyspark.sql import DataFrame

from leanarchive.llm.tables import map_arrow
from leanarchive.llm.textbytes import LOWER, column, runs, slices

# The base patterns and least lengths.
ASSIGN = re.compile(r"""(password|passwd|secret|token|api_?key)["']?\x20*[:=]\x20*["']?([A-Za-z0-9+/_.=-]+)""", re.IGNORECASE | re.ASCII)
ACCESS = re.compile(r"AKIA[A-Z0-9]+")
HEX = re.compile(r"[0-9a-f]+")
LEAST_VALUE, LEAST_ACCESS, LEAST_HEX = 6, 20, 24
#: Kinds in the order of ties at one start; the first three are the base.
KINDS = ("assign", "access", "hex", "pem", "key", "jwt")
BASE = KINDS[:3]

KEYWORDS = (b"password", b"passwd", b"secret", b"token", b"apikey", b"api_key")
LEAST_KEY = 40
PEM = re.compile(r"-----BEGIN ([A-Z0-9 ]*PRIVATE KEY)-----\s*((?:[A-Za-z0-9-]+: [^\n]*\n)*)([A-Za-z0-9+/=\s]+?)-----END \1-----")
ARMOUR = re.compile(r"-----BEGIN PGP PRIVATE KEY BLOCK-----\s*(?:[A-Za-z]+: [^\n]*\n)*([A-Za-z0-9+/=\s]+?)-----END PGP PRIVATE KEY BLOCK-----")
CIPHER = re.compile(r"DEK-Info: [A-Z0-9-]+,([0-9A-Fa-f]{16,32})")
KEY_TEXT = re.compile(r"(?<![A-Za-z0-9+/_-])[A-Za-z0-9+/_-]{40,}={0,2}")
KEY_HEX = re.compile(r"(?<![0-9A-Fa-f])[0-9A-Fa-f]{40,}(?![0-9A-Fa-f])")
TOKEN = re.compile(r"(?<![A-Za-z0-9_-])(eyJ[A-Za-z0-9_-]+)\.([A-Za-z0-9_-]+)\.([A-Za-z0-9_-]*)")
#: Signature bytes of signed-token algorithms whose length is fixed.
SIGNATURE_BYTES = {"HS256": 32, "HS384": 48, "HS512": 64, "ES256": 64, "ES384": 96, "ES512": 132, "EDDSA": 64}

#: Beginnings of the identifiers of password-based encryption schemes.
ENCRYPTION_SCHEMES = (bytes.fromhex("2a864886f70d0105"), bytes.fromhex("2a864886f70d010c01"))

_HEX_BYTE, _B64_BYTE = np.zeros(256, bool), np.zeros(256, bool)
_HEX_BYTE[list(b"0123456789abcdefABCDEF")] = True
_B64_BYTE[list(b"ABCDEFGHIJKLMNOPQRSTUVWXYZabcdefghijklmnopqrstuvwxyz0123456789+/_-")] = True


def decoded(text: str) -> bytes | None:
    """Base64, standard or for URLs, with or without padding; None if it isn't."""
    text = re.sub(r"\s+", "", text).rstrip("=").replace("-", "+").replace("_", "/")
    try:
        return base64.b64decode(text + "=" * (-len(text) % 4), validate=True)
    except (binascii.Error, ValueError):
        return None


def der_items(data: bytes) -> list[tuple[int, bytes]] | None:
    """(tag, content) of the DER items that fill data exactly; None if lengths don't add up."""
    out, at = [], 0
    while at < len(data):
        if at + 2 > len(data):
            return None
        tag, length, at = data[at], data[at + 1], at + 2
        if length & 0x80:
            n = length & 0x7F
            if not 1 <= n <= 4 or at + n > len(data) or data[at] == 0:
                return None
            length, at = int.from_bytes(data[at : at + n], "big"), at + n
            if length < 0x80:
                return None
        if at + length > len(data):
            return None
        out.append((tag, data[at : at + length]))
        at += length
    return out


def is_der_key(data: bytes) -> bool:
    """A private key of a public encoding: numbers of an RSA or DSA key, an EC key, or an algorithm with a wrapped key."""
    outer = der_items(data)
    if not outer or len(outer) != 1 or outer[0][0] != 0x30:
        return False
    inner = der_items(outer[0][1])
    if inner and [t for t, _ in inner] == [0x30, 0x04]:  # a key under a password
        scheme = der_items(inner[0][1])
        return bool(scheme) and scheme[0][0] == 0x06 and scheme[0][1].startswith(ENCRYPTION_SCHEMES) and len(inner[1][1]) >= 16
    if not inner or len(inner) < 2 or inner[0][0] != 0x02 or inner[0][1] not in (b"\0", b"\1"):
        return False
    tags = [t for t, _ in inner]
    if len(inner) in (6, 9) and set(tags) == {0x02}:
        return True
    if tags[1] == 0x04 and inner[0][1] == b"\1" and len(inner[1][1]) >= 16:
        return True
    if tags[1] == 0x30 and len(tags) > 2 and tags[2] == 0x04:
        algorithm = der_items(inner[1][1])
        return bool(algorithm) and algorithm[0][0] == 0x06 and len(inner[2][1]) >= 16
    return False


def is_key_container(data: bytes) -> bool:
    """An OpenSSH private key file: magic, then fields whose lengths nest."""
    magic = b"openssh-key-v1\0"
    if not data.startswith(magic):
        return False
    at = len(magic)
    for _ in range(3):
        if at + 4 > len(data):
            return False
        at += 4 + int.from_bytes(data[at : at + 4], "big")
    return at + 4 <= len(data) and int.from_bytes(data[at : at + 4], "big") >= 1


def is_pem_key(headers: str, body: str) -> bool:
    """A key in DER or a container; with headers that name a cipher, bytes in whole blocks of it."""
    data = decoded(body)
    cipher = CIPHER.search(headers)
    if cipher and "ENCRYPTED" in headers:
        return data is not None and len(data) >= 24 and len(data) % (len(cipher[1]) // 2) == 0
    return is_key(data)


def is_armoured_key(body: str) -> bool:
    """A secret key packet of a mail encryption tool: tag, length and version."""
    lines = body.split()
    if lines and lines[-1].startswith("=") and len(lines[-1]) == 5:
        lines.pop()
    data = decoded("".join(lines))
    if not data or len(data) < 24 or not data[0] & 0x80:
        return False
    if data[0] & 0x40:
        tag, first = data[0] & 0x3F, data[1]
        head, length = (2, first) if first < 192 else (3, ((first - 192) << 8) + data[2] + 192) if first < 224 else (6, int.from_bytes(data[2:6], "big"))
    else:
        tag, n = (data[0] >> 2) & 0x0F, 1 << (data[0] & 3)
        if n == 8:
            return False
        head, length = 1 + n, int.from_bytes(data[1 : 1 + n], "big")
    return tag == 5 and 16 <= length <= len(data) - head and data[head] in (3, 4, 5, 6)


def is_key(data: bytes | None) -> bool:
    return data is not None and len(data) >= 24 and (is_der_key(data) or is_key_container(data))


def is_signed_token(header: str, payload: str, signature: str) -> bool:
    try:
        head, body = json.loads(decoded(header) or b""), json.loads(decoded(payload) or b"")
    except (ValueError, UnicodeDecodeError):
        return False
    if not isinstance(head, dict) or not isinstance(body, dict) or not isinstance(head.get("alg"), str):
        return False
    signed = decoded(signature) or b""
    if head["alg"].lower() == "none":
        return not signature
    return len(signed) == SIGNATURE_BYTES.get(head["alg"].upper(), len(signed)) and len(signed) >= 32


def spans_of(text: str) -> list[tuple[int, int, str]]:
    """(start, end, kind) in code points, by start and then kind."""
    found = [(m.start(), m.end(), "assign") for m in ASSIGN.finditer(text) if len(m[2]) >= LEAST_VALUE]
    found += [(m.start(), m.end(), "access") for m in ACCESS.finditer(text) if m.end() - m.start() >= LEAST_ACCESS]
    found += [(m.start(), m.end(), "hex") for m in HEX.finditer(text) if m.end() - m.start() >= LEAST_HEX]
    found += [(m.start(), m.end(), "pem") for m in PEM.finditer(text) if is_pem_key(m[2], m[3])]
    found += [(m.start(), m.end(), "pem") for m in ARMOUR.finditer(text) if is_armoured_key(m[1])]
    found += [(m.start(), m.end(), "key") for m in KEY_TEXT.finditer(text) if is_key(decoded(m[0]))]
    found += [(m.start(), m.end(), "key") for m in KEY_HEX.finditer(text) if len(m[0]) % 2 == 0 and is_key(bytes.fromhex(m[0]))]
    found += [(m.start(), m.end(), "jwt") for m in TOKEN.finditer(text) if is_signed_token(*m.groups())]
    return sorted(set(found), key=lambda s: (s[0], KINDS.index(s[2]), s[1]))


def suspects(data: np.ndarray, offsets: np.ndarray) -> np.ndarray:
    """Whether each text can have any span: a keyword, an access key's prefix, or a long enough run."""
    out = np.zeros(len(offsets) - 1, dtype=bool)
    for table, least in ((_HEX_BYTE, LEAST_HEX), (_B64_BYTE, LEAST_KEY)):
        start, end = runs(table[data], offsets)
        out[np.searchsorted(offsets, start[end - start >= least], side="right") - 1] = True
    raw, low = data.tobytes(), LOWER[data].tobytes()
    for hay, needles in ((low, KEYWORDS), (raw, (b"AKIA", b"eyJ", b"-----BEGIN "))):
        for needle in needles:
            at = hay.find(needle)
            while at >= 0:
                row = int(np.searchsorted(offsets, at, side="right")) - 1
                out[row] = True
                at = hay.find(needle, int(offsets[row + 1]))
    return out


SCHEMA = "doc_id long, spans array<struct<kind:string,start:long,end:long>>"
_TYPE = pa.list_(pa.struct([("kind", pa.string()), ("start", pa.int64()), ("end", pa.int64())]))


def find_secrets(docs: DataFrame, text: str = "text", id_col: str = "doc_id") -> DataFrame:
    """(doc_id, spans) of every document: kind, start and end in code points of the whole text.

    Null and empty texts have no spans. Every row gives one row, repeated rows
    and null identifiers too. Other columns of docs are not read.
    """

    def run(batches):
        for batch in slices(batches, 1):
            data, offsets = column(batch.column(1))
            hit = suspects(data, offsets)
            texts = batch.column(1)
            spans = [[{"kind": k, "start": s, "end": e} for s, e, k in spans_of(texts[i].as_py())] if hit[i] else [] for i in range(batch.num_rows)]
            yield pa.RecordBatch.from_arrays([batch.column(0).cast(pa.int64()), pa.array(spans, type=_TYPE)], names=["doc_id", "spans"])

    return map_arrow(docs.select(id_col, text), run, SCHEMA)
