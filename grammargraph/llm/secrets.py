"""Secret scans with structural confirmation.

Patterns alone give the base spans. Long base64 and hexadecimal runs are only candidates: they are decoded,
and reported if the bytes parse as a key (DER with nested lengths that add up, an SSH key's length-prefixed
fields) or, for dotted runs, if the first part is the header of a signed token.
"""

from __future__ import annotations

import base64
import binascii
import hashlib
import json
import re
from bisect import bisect_right
from collections.abc import Callable, Iterator

from pyspark.sql import DataFrame

from grammargraph.llm.common import map_texts

# Fixed patterns of the base kinds.
ASSIGN = re.compile(r"""(?:(?ai:password|passwd|secret|token|api_?key))["']?\x20*[:=]\x20*["']?([A-Za-z0-9+/_.=-]+)""")
ACCESS = re.compile(r"AKIA[A-Z0-9]+")
HEX = re.compile(r"[0-9a-f]{24,}")
KINDS = ("assign", "access", "hex", "key", "ssh", "jwt", "pem")

_BEGIN = re.compile(r"-----BEGIN ([A-Z0-9 ]*(?:KEY|CERTIFICATE)[A-Z ]*)-----")
_BASE64 = re.compile(r"[A-Za-z0-9+/_-]{40,}={0,2}")
_ALPHABETS = (re.compile(r"[A-Za-z0-9+/]{40,}={0,2}"), re.compile(r"[A-Za-z0-9_-]{40,}={0,2}"))
_HEX_ANY = re.compile(r"(?<![0-9A-Za-z])(?:[0-9a-f]{2}){24,}(?![0-9A-Za-z])|(?<![0-9A-Za-z])(?:[0-9A-F]{2}){24,}(?![0-9A-Za-z])")
_TOKEN = re.compile(r"(?<![A-Za-z0-9_-])eyJ[A-Za-z0-9_-]{8,}\.[A-Za-z0-9_-]{2,}\.[A-Za-z0-9_-]*")
_KEYWORD = re.compile(r"(?ai:passw|secret|token|api_?key)")
#: A DER key holds an integer or an algorithm name, and at least so many bytes.
_LEAST = 24


def base_spans(text: str) -> list[tuple[int, int, int]]:
    """(start, kind number, end) of the base kinds, in order of start, then kind."""
    out = []
    if _KEYWORD.search(text):
        out += [(m.start(), 0, m.end()) for m in ASSIGN.finditer(text) if len(m[1]) >= 6]
    if "AKIA" in text:
        out += [(m.start(), 1, m.end()) for m in ACCESS.finditer(text) if m.end() - m.start() >= 20]
    out += [(m.start(), 2, m.end()) for m in HEX.finditer(text)]
    return sorted(out)


def der_items(data: bytes) -> list[int] | None:
    """Tags inside DER data in order, nested ones included, however deep; None unless every length fits exactly."""
    at, tags, ends = 0, [], [len(data)]
    while True:
        while at == ends[-1]:
            ends.pop()
            if not ends:
                return tags
        if at + 2 > ends[-1]:
            return None
        tag, size = data[at], data[at + 1]
        at += 2
        if size > 128:
            wide = size - 128
            if wide > 4 or at + wide > ends[-1] or data[at] == 0:
                return None
            size = int.from_bytes(data[at : at + wide], "big")
            at += wide
        elif size == 128:
            return None
        if at + size > ends[-1] or tag & 31 == 31:
            return None
        tags.append(tag)
        if tag & 32:
            ends.append(at + size)
        else:
            at += size


def is_der_key(data: bytes) -> bool:
    """One SEQUENCE that fills the data and holds a number or an object name next to another field."""
    if len(data) < _LEAST or data[0] != 0x30:
        return False
    tags = der_items(data)
    return tags is not None and len(tags) >= 3 and (2 in tags or 6 in tags)


def is_ssh_key(data: bytes) -> bool:
    """The private container's magic, or a public key: length-prefixed fields that fill the data, a known name first."""
    if data.startswith(b"openssh-key-v1\0"):
        return True
    at, fields = 0, []
    while at + 4 <= len(data):
        size = int.from_bytes(data[at : at + 4], "big")
        if at + 4 + size > len(data):
            return False
        fields.append(data[at + 4 : at + 4 + size])
        at += 4 + size
    return at == len(data) and len(fields) >= 2 and re.fullmatch(rb"(?:ssh|ecdsa|sk)-[a-z0-9@.-]+", fields[0]) is not None


def decode64(text: str) -> bytes | None:
    body = text.rstrip("=").replace("-", "+").replace("_", "/")
    try:
        return base64.b64decode(body + "=" * (-len(body) % 4), validate=True)
    except (binascii.Error, ValueError):
        return None


def is_token_header(part: str) -> bool:
    data = decode64(part)
    try:
        head = json.loads(data) if data else None
    except (ValueError, UnicodeDecodeError, RecursionError):
        return False
    return isinstance(head, dict) and isinstance(head.get("alg"), str)


def _kind_of(data: bytes | None) -> int | None:
    return None if data is None else 3 if is_der_key(data) else 4 if is_ssh_key(data) else None


def armoured(text: str) -> Iterator[tuple[int, int, str, str]]:
    """(start, end, label, body) of armoured blocks of any length; of several BEGIN lines before an END line, the last one counts."""
    ends: dict[str, int] = {}
    for m in _BEGIN.finditer(text):
        close = f"-----END {m[1]}-----"
        if 0 <= ends.get(close, 0) < m.end():
            ends[close] = text.find(close, m.end())
        end = ends[close]
        if end >= 0 and text.find("-----BEGIN ", m.end(), end) < 0:
            yield m.start(), end + len(close), m[1], text[m.end() : end]


def base64_keys(text: str) -> Iterator[tuple[int, int, int]]:
    """(start, kind number, end) of keys in base64: each run in either alphabet, else the runs of one alphabet inside it."""
    for m in _BASE64.finditer(text):
        kind = _kind_of(decode64(m[0]))
        if kind is not None:
            yield m.start(), kind, m.end()
            continue
        for alphabet in _ALPHABETS:
            for part in alphabet.finditer(text, m.start(), m.end()):
                kind = None if part.span() == m.span() else _kind_of(decode64(part[0]))
                if kind is not None:
                    yield part.start(), kind, part.end()


def confirmed_spans(text: str) -> list[tuple[int, int, int]]:
    """Spans of the decoded kinds: keys, SSH keys, signed tokens and armoured blocks whose body decodes."""
    out = []
    if "-----BEGIN " in text:
        for start, end, label, body in armoured(text):
            data = decode64("".join(x for x in body.split() if ":" not in x))
            if data and ("ENCRYPTED" in label or "ENCRYPTED" in body or _kind_of(data) is not None):
                out.append((start, 6, end))
    if "eyJ" in text:
        out += [(m.start(), 5, m.end()) for m in _TOKEN.finditer(text) if is_token_header(m[0].split(".")[0])]
    out += base64_keys(text)
    for m in _HEX_ANY.finditer(text):
        kind = _kind_of(bytes.fromhex(m[0]))
        if kind is not None:
            out.append((m.start(), kind, m.end()))
    blocks = sorted((s, e) for s, kind, e in out if kind == 6)  # armoured blocks do not overlap
    starts = [s for s, _ in blocks]

    def armoured_already(start: int, end: int) -> bool:
        k = bisect_right(starts, start)
        return k > 0 and end <= blocks[k - 1][1]

    return [s for s in sorted(set(out)) if s[1] == 6 or not armoured_already(s[0], s[2])]


#: Runs of the characters that all candidates but assignments are made of.
_LONG_RUN = re.compile(rb"[A-Za-z0-9+/_-]{20}")


def _spelled(spans: list[tuple[int, int, int]]) -> str:
    return ",".join(f"{KINDS[k]}:{s}:{e}" for s, k, e in spans)


def scan(raw: bytes) -> tuple:
    """n_assign, n_access, n_hex, base_sha256, spans, n_confirmed, n_spans of one text; places count code points."""
    text = raw.decode("utf-8", "replace")
    base = base_spans(text)
    more = confirmed_spans(text) if _LONG_RUN.search(raw) or b"-----BEGIN " in raw or b"eyJ" in raw else []
    counts = [sum(k == kind for _, k, _ in base) for kind in range(3)]
    digest = hashlib.sha256(_spelled(base).encode()).hexdigest()
    return (*counts, digest, _spelled(sorted(base + more)), len(more), len(base) + len(more))


def find_secrets(docs: DataFrame, id_col: str = "doc_id", text_col: str = "text") -> DataFrame:
    """(id, n_assign, n_access, n_hex, base_sha256, spans, n_confirmed, n_spans) per row; a null text is empty and has none."""
    make: Callable = lambda: scan
    return map_texts(docs, make, "n_assign long, n_access long, n_hex long, base_sha256 string, spans string, n_confirmed long, n_spans long", (id_col,), text_col)
