"""Secret scan: plain patterns, and candidates that are confirmed by their structure.

A base64 or hex candidate is reported only if it decodes to a key: a PEM block (with header lines and escaped line ends too)
or bare text (in either alphabet, wrapped or glued to other text) whose bytes are DER with lengths that nest exactly, a PEM block with
the OpenSSH container (or that container without the marks), a public key line whose nested lengths fill it and whose first field is
the algorithm that the line names, or a signed token whose first part is a JSON header naming an
algorithm. Base spans stay as they are; confirmed ones are added as kinds ``pem``, ``der``, ``jwt`` and ``sshpub``. Public keys are reported, not redacted.

Edge cases: null and empty texts have no spans; rows are independent, so repeated rows give repeated
results; whole texts are scanned, of any length; other columns are not read.
"""

from __future__ import annotations

import base64
import binascii
import hashlib
import json
import re
from collections.abc import Iterator

import pyarrow as pa
from pyspark.sql import DataFrame, SparkSession

from .common import returning, table

KINDS = ("assign", "access", "hex", "pem", "der", "jwt", "sshpub")
_PUBLIC = 6
# The base patterns.
ASSIGN = re.compile(r"""(password|passwd|secret|token|api_?key)["']?\x20*[:=]\x20*["']?([A-Za-z0-9+/_.=-]+)""", re.IGNORECASE | re.ASCII)
ACCESS = re.compile(r"AKIA[A-Z0-9]+")
HEX = re.compile(r"[0-9a-f]{16,}")
# Candidates for structural confirmation.
PEM = re.compile(r"-----BEGIN ([A-Z0-9 ]{1,40})-----((?:(?!-----).)+)-----END \1-----", re.DOTALL)
_ESCAPED_LINE = re.compile(r"\\r\\n|\\n|\\r")
# DER begins with a SEQUENCE: 0x30, in base64 an M and a letter up to P, wherever it stands in a run.
DER_START = re.compile(r"M(?=[A-P][A-Za-z0-9+/_-]{6})")
_RUN, _WRAP = re.compile(r"[A-Za-z0-9+/_-]+"), re.compile(r"(?:\r?\n|\\r\\n|\\n)[ \t]*")
_URL_SAFE = str.maketrans("-_", "+/")
#: Characters of base64 of the shortest bare key, and of a line that may be followed by another.
_LEAST, _LINE = 40, 16
HEX_DER = re.compile(r"30[0-9a-fA-F]{38,}")
# Parts joined by dots; each run is looked at once.
DOTTED = re.compile(r"(?<![A-Za-z0-9_.-])[A-Za-z0-9_-]++(?:\.[A-Za-z0-9_-]*+)+")
SSH_LINE = re.compile(r"(?<![a-z0-9-])((?:sk-)?(?:ssh-(?:rsa|dss|ed25519)|ecdsa-sha2-nistp\d{3})(?:@openssh\.com)?) +(AAAA[A-Za-z0-9+/]++={0,2})")
# The base64 of the OpenSSH container's magic, up to its last whole character.
SSH_MAGIC = "b3BlbnNzaC1rZXktdjEA"
_CONSTRUCTED, _MAX_DEPTH = 0x20, 24
_DER_TAGS = {1, 2, 3, 4, 5, 6, 10, 12, 16, 17, 19, 22, 23}


def der_exact(data: bytes) -> bool:
    """Whether the bytes are one SEQUENCE whose nested elements fill it exactly and hold an INTEGER or
    an OBJECT IDENTIFIER, as all key encodings do. Walks with a stack; no recursion."""
    if len(data) < 16 or data[0] != 0x30:
        return False
    seen, spans = set(), [(0, len(data), 0)]
    first = True
    while spans:
        at, end, depth = spans.pop()
        while at < end:
            if at + 2 > end:
                return False
            tag, size, at = data[at], data[at + 1], at + 2
            if size == 0x80 or tag & 0x1F == 0x1F or not tag & 0xC0 and tag & 0x1F not in _DER_TAGS:
                return False
            if size > 0x80:
                many = size & 0x7F
                if many > 4 or at + many > end:
                    return False
                size, at = int.from_bytes(data[at : at + many], "big"), at + many
                if size < 0x80 or many > 1 and size < 1 << 8 * (many - 1):
                    return False
            if at + size > end or first and at + size != len(data):
                return False
            first = False
            if tag & _CONSTRUCTED:
                if depth >= _MAX_DEPTH:
                    return False
                spans.append((at, at + size, depth + 1))
            else:
                if tag == 2 and not size:
                    return False
                seen.add(tag)
            at += size
    return bool(seen & {2, 6})


def _decoded(text: str) -> bytes | None:
    try:
        return base64.b64decode(text + "=" * (-len(text) % 4), validate=True)
    except (binascii.Error, ValueError):
        return None


def der_size(head: bytes) -> int:
    """Bytes of the DER element that begins so, with its tag and length; 0 for an unknown length."""
    if head[1] < 0x80:
        return 2 + head[1]
    many = head[1] & 0x7F
    return 2 + many + int.from_bytes(head[2 : 2 + many], "big") if 1 <= many <= 4 else 0


def bare_der(text: str, start: int) -> int | None:
    """The end of the base64 of a DER key that begins at ``start``, wrapped over lines or not, in either alphabet. How many
    characters there are follows from the key's own length, so what is glued to its end doesn't matter."""
    left = -(-der_size(_decoded(text[start : start + 8].translate(_URL_SAFE))) * 4 // 3)
    if not _LEAST <= left <= len(text) - start:
        return None
    parts, at = [], start
    while left:
        run = _RUN.match(text, at, min(len(text), at + left))
        if run is None:
            return None
        parts.append(run[0])
        left, at = left - len(run[0]), run.end()
        if left:
            wrap = _WRAP.match(text, at)
            if wrap is None or len(run[0]) < _LINE:
                return None
            at = wrap.end()
    data = _decoded("".join(parts).translate(_URL_SAFE))
    if data is None or not der_exact(data):
        return None
    for _ in range(2):
        at += text[at : at + 1] == "="
    return at


def openssh_size(data: bytes) -> int:
    """Bytes of the OpenSSH private key that begins so: its magic, then length-prefixed fields (cipher, derivation, its options; then, after their
    number, the public keys and the private part); 0 if these don't say, or not yet."""
    magic = b"openssh-key-v1\0"
    if not data.startswith(magic):
        return 0
    at, fields, counted = len(magic), 3, False
    while fields:
        if at + 4 > len(data):
            return 0
        at, fields = at + 4 + int.from_bytes(data[at : at + 4], "big"), fields - 1
        if not fields and not counted:
            keys, at, counted = int.from_bytes(data[at : at + 4], "big"), at + 4, True
            if not keys or at > len(data):
                return 0
            fields = keys + 1
    return at


def openssh_exact(data: bytes) -> bool:
    return 0 < openssh_size(data) == len(data)


#: Characters of base64 in which an OpenSSH key must tell its size.
_HEAD = 1 << 16


def bare_openssh(text: str, start: int) -> int | None:
    """The end of the base64 of an OpenSSH key that begins at ``start``, wrapped over lines or not; what is glued to its end doesn't matter."""
    parts, held, left, at = [], 0, 0, start
    while True:
        run = _RUN.match(text, at, len(text) if not left else at + left - held)
        if run is None:
            return None
        parts.append(run[0])
        held, at = held + len(run[0]), run.end()
        if not left:
            head = "".join(parts)[:_HEAD].translate(_URL_SAFE)
            left = -(-openssh_size(_decoded(head[: len(head) // 4 * 4]) or b"") * 4 // 3)
            if not left and held >= _HEAD:
                return None
        if left and held >= left:
            at -= held - left
            break
        wrap = _WRAP.match(text, at)
        if wrap is None or len(run[0]) < _LINE:
            return None
        at = wrap.end()
    data = _decoded("".join(parts)[:left].translate(_URL_SAFE))
    if data is None or not openssh_exact(data):
        return None
    for _ in range(2):
        at += text[at : at + 1] == "="
    return at


def public_key(name: str, body: str) -> bool:
    """Whether the body is length-prefixed fields that fill it exactly, the first of them the name."""
    data = _decoded(body.rstrip("="))
    if data is None:
        return False
    at, fields = 0, []
    while at + 4 <= len(data):
        size = int.from_bytes(data[at : at + 4], "big")
        fields.append(data[at + 4 : at + 4 + size])
        at += 4 + size
    return at == len(data) and len(fields) > 1 and fields[0] == name.encode()


def tokens(text: str) -> list[tuple[int, int]]:
    """Signed tokens: three parts of a dotted run, the first with a header at its first or last possible place."""
    out = []
    for m in DOTTED.finditer(text):
        parts, at, i = m[0].split("."), m.start(), 0
        begins = [at]
        for part in parts[:-1]:
            begins.append(begins[-1] + len(part) + 1)
        while i + 2 < len(parts):
            for head in sorted({parts[i].find("eyJ"), parts[i].rfind("eyJ")}):
                if head >= 0 and parts[i + 1] and token_header(parts[i][head:]):
                    out.append((begins[i] + head, begins[i + 2] + len(parts[i + 2])))
                    i += 2
                    break
            i += 1
    return out


def pem_body(body: str) -> bool:
    """Whether what stands between the marks is a key: lines of base64 (ends may be escaped) of DER or of the OpenSSH
    container, after header lines if any; an encrypted one, by its headers, is whole blocks of a cipher."""
    lines = [x.strip() for x in _ESCAPED_LINE.sub("\n", body).splitlines()]
    headers = [x for x in lines if ":" in x]
    data = _decoded("".join("".join(x for x in lines if ":" not in x).split()))
    if not data:
        return False
    sealed = any(h.startswith("Proc-Type:") and "ENCRYPTED" in h for h in headers) and any(h.startswith("DEK-Info:") for h in headers)
    return der_exact(data) or openssh_exact(data) or sealed and len(data) >= 16 and len(data) % 8 == 0


def token_header(candidate: str) -> bool:
    try:
        head = json.loads(base64.urlsafe_b64decode(candidate.split(".")[0] + "==="))
    except (ValueError, RecursionError):
        return False
    return isinstance(head, dict) and isinstance(head.get("alg"), str)


def base_spans(text: str) -> list[tuple[int, int, int]]:
    """(start, number of the kind, end) of the base patterns, by start and kind."""
    found = []
    # The plain tests are much cheaper than the patterns and let most texts pass by. They fold case as ASCII does or wider.
    folded = text.lower()
    if "passw" in folded or "secret" in folded or "token" in folded or "api" in folded:
        found += [(m.start(), 0, m.end()) for m in ASSIGN.finditer(text) if m.end(2) - m.start(2) >= 12]
    if "AKIA" in text:
        found += [(m.start(), 1, m.end()) for m in ACCESS.finditer(text) if m.end() - m.start() >= 18]
    found += [(m.start(), 2, m.end()) for m in HEX.finditer(text)]
    return sorted(found)


def confirmed_spans(text: str) -> list[tuple[int, int, int]]:
    found, taken = [], []
    if "-----BEGIN " in text:
        for m in PEM.finditer(text):
            if pem_body(m[2]):
                found.append((m.start(), 3, m.end()))
                taken.append((m.start(), m.end()))
    if "eyJ" in text:
        found += [(a, 5, b) for a, b in tokens(text)]
    if " AAAA" in text:
        found += [(m.start(), _PUBLIC, m.end()) for m in SSH_LINE.finditer(text) if public_key(m[1], m[2])]
    at = 0
    while (at := text.find(SSH_MAGIC, at)) >= 0:
        stop = _RUN.match(text, at).end()
        for begin in sorted({at, text.rfind(SSH_MAGIC, at, stop)}):  # the first and the last of a run, however many it holds
            if not any(a <= begin < b for a, b in taken) and (end := bare_openssh(text, begin)) is not None:
                found.append((begin, 4, end))
                taken.append((begin, end))
                stop = max(stop, end)
        at = stop
    at = 0
    while (m := DER_START.search(text, at)) is not None:
        at, end = m.end(), None
        if not any(a <= m.start() < b for a, b in taken) and (end := bare_der(text, m.start())) is not None:
            found.append((m.start(), 4, end))
            at = end
    for m in HEX_DER.finditer(text):
        if len(m[0]) % 2 == 0 and not any(a <= m.start() < b for a, b in taken) and der_exact(bytes.fromhex(m[0])):
            found.append((m.start(), 4, m.end()))
    return found


def joined(spans: list[tuple[int, int, int]]) -> str:
    return ",".join(f"{KINDS[k]}:{a}:{b}" for a, k, b in sorted(spans))


def scan(text: str | None) -> tuple[int, int, int, str, str]:
    base = base_spans(text or "")
    counts = [sum(k == i for _, k, _ in base) for i in range(3)]
    return *counts, hashlib.sha256(joined(base).encode()).hexdigest(), joined(base + confirmed_spans(text or ""))


def redact(text: str | None) -> str | None:
    """The text with every span replaced by its kind; of overlapping spans the first names it."""
    if not text:
        return text
    out, at = [], 0
    for a, k, b in sorted(base_spans(text) + [x for x in confirmed_spans(text) if x[1] != _PUBLIC]):
        if a >= at:
            out += [text[at:a], f"[{KINDS[k]}]"]
        at = max(at, b)
    return "".join([*out, text[at:]]) if out else text


@returning
def _scan(batches: Iterator[pa.RecordBatch]) -> Iterator[pa.RecordBatch]:
    for batch in batches:
        rows = list(zip(*map(scan, (t.as_py() for t in batch.column("text"))), strict=True)) or [[]] * 5
        yield pa.RecordBatch.from_arrays(
            [batch.column("doc_id").cast(pa.int64()), *(pa.array(c, pa.int64()) for c in rows[:3]), *(pa.array(c, pa.string()) for c in rows[3:])],
            ["doc_id", "n_assign", "n_access", "n_hex", "base_sha256", "spans"],
        )


def scan_secrets(docs: DataFrame) -> DataFrame:
    """One row per document with counts, digest and spans; a narrow map, no shuffle."""
    return docs.select("doc_id", "text").mapInArrow(_scan, "doc_id long, n_assign long, n_access long, n_hex long, base_sha256 string, spans string")


@returning
def _redact(batches: Iterator[pa.RecordBatch]) -> Iterator[pa.RecordBatch]:
    for batch in batches:
        at = batch.schema.get_field_index("text")
        texts = pa.array([redact(t.as_py()) for t in batch.column(at)], batch.schema.field(at).type)
        yield batch.set_column(at, batch.schema.field(at), texts)


def redact_secrets(docs: DataFrame) -> DataFrame:
    """All documents and columns, with the secrets of ``text`` replaced."""
    return docs.mapInArrow(_redact, docs.schema)


def op7_structural_secrets(spark: SparkSession, sf_dir: str) -> DataFrame:
    return scan_secrets(table(spark, sf_dir, "documents"))
