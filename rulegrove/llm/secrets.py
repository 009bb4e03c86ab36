"""Secret scan with structural confirmation.

Pattern rules find labelled credentials, access-key ids and long hexadecimal runs.  Beyond
them, every base64 or hexadecimal candidate and every dotted token is decoded, and reported
only if its structure holds: a signed-token header that is a JSON object with an ``alg``, an
ASN.1 key encoding whose nested lengths add up exactly, or a length-prefixed SSH key blob.
Base64 is read in both alphabets and over line breaks, armoured or not; armour may carry header
lines, and an encrypted private key (an algorithm and an octet string) counts as a key.

Edge cases: null or empty text has no spans; repeated rows are scanned independently; extra
columns are ignored; an empty table gives an empty result.  Whole texts are scanned, in any
length, with memory in proportion to one batch.
"""

from __future__ import annotations

import base64
import binascii
import hashlib
import json
import re
from collections.abc import Iterator

import pyarrow as pa
from pyspark.sql import DataFrame

from .text import filled

#: The pattern rules of the base scan, in the order in which ties of position are listed.
ASSIGN = re.compile(r"""(password|passwd|secret|token|api_?key)["']?\x20*[:=]\x20*["']?([A-Za-z0-9+/_.=-]+)""", re.ASCII | re.IGNORECASE)
ACCESS = re.compile(r"AKIA[A-Z0-9]+")
HEX = re.compile(r"[0-9a-f]{24,}")

#: Candidates for decoding.
DOTTED = re.compile(r"(?<![A-Za-z0-9_-])e[yw3][A-Za-z0-9_-]{6,}\.[A-Za-z0-9_-]{4,}\.[A-Za-z0-9_-]*")  # a brace, then a quote, white space or another sign
BASE64 = re.compile(r"[A-Za-z0-9+/_-]{40,}={0,2}")
#: Lines of equal alphabet, all but the last of at least 40 signs.
WRAPPED = re.compile(r"(?<![A-Za-z0-9+/_-])(?:[A-Za-z0-9+/_-]{40,}\r?\n[ \t]*)+[A-Za-z0-9+/_-]+={0,2}")
ARMOUR = re.compile(r"-----BEGIN ([A-Z0-9 ]+)-----\s*((?:[A-Za-z][A-Za-z0-9-]*:[^\n]*\n\s*)*)([A-Za-z0-9+/=\s]+?)-----END \1-----")
LONG_HEX = re.compile(r"(?:[0-9a-fA-F]{2}){48,}")

KINDS = ("assign", "access", "hex", "jwt", "der", "ssh", "pem")
_RANK = {k: i for i, k in enumerate(KINDS)}


def unbase64(text: str) -> bytes | None:
    """Decoded bytes of standard or URL-safe base64 with or without padding; None if it is neither."""
    body = text.rstrip("=").replace("-", "+").replace("_", "/")
    if len(body) % 4 == 1:
        return None
    try:
        return base64.b64decode(body + "=" * (-len(body) % 4), validate=True)
    except (binascii.Error, ValueError):
        return None


def signed_token(text: str) -> bool:
    """Three dotted parts; the first is a JSON object that names its algorithm, the second decodes too."""
    head, body, _ = text.split(".")
    raw, rest = unbase64(head), unbase64(body)
    if not raw or rest is None or raw[:1] != b"{":
        return False
    try:
        said = json.loads(raw)
    except (ValueError, RecursionError):
        return False
    return isinstance(said, dict) and isinstance(said.get("alg"), str)


def elements(data: bytes, depth: int = 0) -> list[tuple[int, bytes]] | None:
    """The ASN.1 elements that fill data exactly; None if a tag or a length doesn't fit.

    Constructed elements must be filled exactly in turn, so nested lengths are confirmed."""
    out, i = [], 0
    while i < len(data):
        if i + 2 > len(data) or depth > 12:
            return None
        tag, n = data[i], data[i + 1]
        i += 2
        if tag & 0x1F == 0x1F or n == 0x80:
            return None
        if n > 0x80:
            k = n & 0x7F
            if k > 4 or i + k > len(data) or data[i] == 0:
                return None
            n = int.from_bytes(data[i : i + k], "big")
            if n < 0x80:
                return None
            i += k
        if i + n > len(data):
            return None
        body = data[i : i + n]
        if tag & 0x20 and elements(body, depth + 1) is None:
            return None
        out.append((tag, body))
        i += n
    return out


def key_encoding(data: bytes) -> bool:
    """A single ASN.1 sequence laid out as a private or public key: a version and integers or an octet string, or an algorithm and a bit string (public) or an octet string (encrypted)."""
    if len(data) < 32 or data[0] != 0x30:
        return False
    top = elements(data)
    if not top or len(top) != 1:
        return False
    inner = elements(top[0][1])
    if not inner or len(inner) < 2:
        return False
    tags = [t for t, _ in inner]
    if tags[0] == 0x02 and len(inner[0][1]) == 1:  # a version first
        return tags.count(0x02) >= 6 or 0x04 in tags[1:3]
    if tags[0] == 0x02:  # two integers: modulus and exponent
        return tags == [0x02, 0x02] and len(inner[0][1]) >= 64
    return tags[0] == 0x30 and (tags[1] == 0x03 or (tags == [0x30, 0x04] and names_algorithm(inner[0][1])))


def names_algorithm(data: bytes) -> bool:
    """An algorithm identifier: an object identifier first."""
    return (elements(data) or [(0, b"")])[0][0] == 0x06


def ssh_blob(data: bytes) -> bool:
    """Length-prefixed fields that fill the blob exactly, the first one naming the algorithm; or the opening of a private key file."""
    if data.startswith(b"openssh-key-v1\0"):
        return True
    fields, i = [], 0
    while i < len(data):
        if i + 4 > len(data):
            return False
        n = int.from_bytes(data[i : i + 4], "big")
        i += 4
        if i + n > len(data):
            return False
        fields.append(data[i : i + n])
        i += n
    return len(fields) >= 2 and bool(re.fullmatch(rb"(ssh|ecdsa|sk)-[a-z0-9@.-]+", fields[0]))


def decoded_kind(data: bytes | None) -> str | None:
    if not data:
        return None
    return "der" if key_encoding(data) else "ssh" if ssh_blob(data) else None


def opens_key(text: str) -> bool:
    """What a sequence tag, a short length prefix or the key file's name encode to."""
    return text[0] in "MA" or text.startswith("b3Blb")


def base_spans(text: str) -> list[tuple[int, int, str]]:
    """(start, end, kind) found by the pattern rules, leftmost and non-overlapping per kind."""
    out = []
    if ":" in text or "=" in text:
        out += [(m.start(), m.end(), "assign") for m in ASSIGN.finditer(text) if m.end(2) - m.start(2) >= 6]
    if "AKIA" in text:
        out += [(m.start(), m.end(), "access") for m in ACCESS.finditer(text) if m.end() - m.start() >= 20]
    out += [(m.start(), m.end(), "hex") for m in HEX.finditer(text)]
    return sorted(out, key=lambda x: (x[0], _RANK[x[2]], x[1]))


def confirmed_spans(text: str) -> list[tuple[int, int, str]]:
    """(start, end, kind) of candidates whose decoded structure was confirmed."""
    out = []
    if "-----BEGIN " in text:
        for m in ARMOUR.finditer(text):
            # a body enciphered under its header lines has no structure left to confirm: whole cipher blocks do
            raw = unbase64("".join(m[3].split()))
            if decoded_kind(raw) or (raw and "ENCRYPTED" in m[2] and len(raw) >= 64 and len(raw) % 8 == 0):
                out.append((m.start(), m.end(), "pem"))
    if "ey" in text or "ew" in text or "e3" in text:
        out += [(m.start(), m.end(), "jwt") for m in DOTTED.finditer(text) if signed_token(m[0])]
    for m in WRAPPED.finditer(text):
        if opens_key(m[0]) and (kind := decoded_kind(unbase64("".join(m[0].split())))):
            out.append((m.start(), m.end(), kind))
    for m in BASE64.finditer(text):
        if opens_key(m[0]) and (kind := decoded_kind(unbase64(m[0]))):
            out.append((m.start(), m.end(), kind))
    for m in LONG_HEX.finditer(text):
        if m[0][:2] in ("30", "00") and (kind := decoded_kind(bytes.fromhex(m[0]))):
            out.append((m.start(), m.end(), kind))
    return out


def spans(text: str | None) -> list[tuple[int, int, str]]:
    """All spans of a text by start, then kind; null has none."""
    if not text:
        return []
    return sorted({*base_spans(text), *confirmed_spans(text)}, key=lambda x: (x[0], _RANK[x[2]], x[1]))


def joined(found: list[tuple[int, int, str]]) -> str:
    return ",".join(f"{k}:{a}:{b}" for a, b, k in found)


def scan(docs: DataFrame, text: str = "text", keep: tuple[str, ...] = ("doc_id",)) -> DataFrame:
    """One row per document: the kept columns and ``secrets``, an array of (kind, start, end) in code points, end exclusive.

    A narrow transformation: no shuffle, one Arrow pass, any task can be run again alone."""
    fields = ", ".join(f"`{c}` {docs.schema[c].dataType.simpleString()}" for c in keep)

    def run(batches: Iterator[pa.RecordBatch]) -> Iterator[pa.RecordBatch]:
        item = pa.struct([("kind", pa.string()), ("start", pa.int64()), ("end", pa.int64())])
        for batch in batches:
            found = [[{"kind": k, "start": a, "end": b} for a, b, k in spans(t)] for t in filled(batch.column(text)).to_pylist()]
            yield pa.RecordBatch.from_arrays([*[batch.column(c) for c in keep], pa.array(found, pa.list_(item))], [*keep, "secrets"])

    return docs.select(*dict.fromkeys([*keep, text])).mapInArrow(run, f"{fields}, secrets array<struct<kind:string,start:bigint,end:bigint>>")


def redact(text: str | None, mask: str = "[SECRET]") -> str | None:
    """The text with every span replaced; overlapping spans become one mask."""
    if not text:
        return text
    out, at = [], 0
    for a, b, _ in spans(text):
        if a >= at:
            out += [text[at:a], mask]
        at = max(at, b)
    return "".join([*out, text[at:]])


def redacted(docs: DataFrame, text: str = "text") -> DataFrame:
    """The same rows and columns with every secret masked; null stays null."""

    def run(batches: Iterator[pa.RecordBatch]) -> Iterator[pa.RecordBatch]:
        for batch in batches:
            i = batch.schema.get_field_index(text)
            yield batch.set_column(i, batch.schema.field(i), pa.array([redact(t) for t in batch.column(i).to_pylist()], batch.schema.field(i).type))

    return docs.mapInArrow(run, docs.schema)


def query(docs: DataFrame) -> DataFrame:
    """The digest columns, derived from the operator's spans."""
    from pyspark.sql import functions as F

    text = lambda x: F.array_join(F.transform(x, lambda s: F.concat_ws(":", s["kind"], s["start"], s["end"])), ",")
    base = F.filter("secrets", lambda s: s["kind"].isin("assign", "access", "hex"))
    n = lambda k: F.size(F.filter("secrets", lambda s: s["kind"] == k)).cast("long").alias(f"n_{k}")
    return scan(docs).select("doc_id", n("assign"), n("access"), n("hex"), F.sha2(text(base), 256).alias("base_sha256"), text(F.col("secrets")).alias("spans"))


def digest(text: str | None) -> str:
    """Lower-case hex digest of the joined base spans of a text."""
    return hashlib.sha256(joined(base_spans(text or "")).encode()).hexdigest()
