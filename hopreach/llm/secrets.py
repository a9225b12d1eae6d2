"""Secret scans: an Aho-Corasick keyword prefilter, anchored expressions, checksums.

One automaton finds every keyword of every kind in a single pass; the expression of a
kind is tried only at a hit, anchored there, and a match moves the kind's position on, so
the spans are those of a leftmost, non-overlapping search of the whole text. Runs of
hexadecimal digits have no keyword and are found by a class scan. Kinds with an embedded
checksum count only if it holds.

Kinds, in order: assign (a secret-like name, : or =, and a value of 12 or more), access
(AKIA and 18 or more in all), hex (16 or more), token (prefix, 30 characters and their
CRC-32 as six base-62 digits, as code hosts and package registries issue them), wif (a
base-58 key whose last four bytes are its double SHA-256). Positions are code points.

Defined cases: null is an empty text without spans; repeated rows are scanned each; an
empty table gives no rows; extra columns are ignored.
"""

from __future__ import annotations

import hashlib
import re
import zlib

import ahocorasick
import pyarrow as pa
from pyspark.sql import DataFrame
from pyspark.sql import functions as F

from hopreach.llm.common import map_arrow

BASE_KINDS = ("assign", "access", "hex")
KINDS = (*BASE_KINDS, "token", "wif")

#: Names in front of secrets, key and token prefixes, digit sets.
_NAMES = ("password", "passwd", "secret", "token", "apikey", "api_key")
_PREFIXES = ("ghp_", "gho_", "ghu_", "ghs_", "ghr_", "npm_")
_BASE62 = "0123456789ABCDEFGHIJKLMNOPQRSTUVWXYZabcdefghijklmnopqrstuvwxyz"
_BASE58 = "123456789ABCDEFGHJKLMNPQRSTUVWXYZabcdefghijkmnopqrstuvwxyz"

_ASSIGN = re.compile(r"""(password|passwd|secret|token|api_?key)["']?\x20*[:=]\x20*["']?([A-Za-z0-9+/_.=-]+)""", re.IGNORECASE | re.ASCII)
_ACCESS = re.compile(r"AKIA[A-Z0-9]+")
_HEX = re.compile(r"[0-9a-f]{16,}")
_TOKEN = re.compile(r"(?:gh[pousr]|npm)_([A-Za-z0-9]{36})(?![A-Za-z0-9])")
_WIF = re.compile(r"[5KL][1-9A-HJ-NP-Za-km-z]{50,51}(?![1-9A-HJ-NP-Za-km-z])")
_WIF_START = re.compile(r"(?<![0-9A-Za-z])[5KL](?=[1-9A-HJ-NP-Za-km-z]{50})")

SPANS = "array<struct<kind:string,start:long,end:long>>"


def crc_token_holds(body: str) -> bool:
    """Are the last six of 36 characters the base-62 CRC-32 of the other 30?"""
    number, digits = zlib.crc32(body[:30].encode()), ""
    for _ in range(6):
        number, d = divmod(number, 62)
        digits = _BASE62[d] + digits
    return digits == body[30:]


def wif_holds(key: str) -> bool:
    """Does a base-58 private key end in the first four bytes of its double SHA-256?"""
    number = 0
    for c in key:
        number = number * 58 + _BASE58.index(c)
    raw = number.to_bytes(max(1, (number.bit_length() + 7) // 8), "big")
    return len(raw) in (37, 38) and raw[0] == 0x80 and hashlib.sha256(hashlib.sha256(raw[:-4]).digest()).digest()[:4] == raw[-4:]


def _automaton() -> ahocorasick.Automaton:
    out = ahocorasick.Automaton()
    for kind, words in (("assign", _NAMES), ("access", ("akia",)), ("token", _PREFIXES)):
        for w in words:
            out.add_word(w, (kind, len(w)))
    out.make_automaton()
    return out


_UPPER = {c: c + 32 for c in range(65, 91)}


class Scanner:
    def __init__(self):
        self.keywords = _automaton()

    def spans(self, text: str) -> list[tuple[int, int, int]]:
        """(start, number of the kind, end) of every secret, in order."""
        lower = text.lower()
        if len(lower) != len(text):  # some capitals have longer small forms
            lower = text.translate(_UPPER)
        out, at = [], {"assign": 0, "access": 0, "token": 0}
        hits = sorted((last - n + 1, kind) for last, (kind, n) in self.keywords.iter(lower))
        for start, kind in hits:
            if start < at[kind]:
                continue
            if kind == "assign":
                m = _ASSIGN.match(text, start)
                good = m and len(m[2]) >= 12
            elif kind == "access":
                m = _ACCESS.match(text, start)
                good = m and len(m[0]) >= 18
            else:
                m = _TOKEN.match(text, start)
                good = m and crc_token_holds(m[1])
            if m:
                at[kind] = m.end()
            if good:
                out.append((start, KINDS.index(kind), m.end()))
        out += [(m.start(), 2, m.end()) for m in _HEX.finditer(text)]
        for m in _WIF_START.finditer(text):
            key = _WIF.match(text, m.start())
            if key and wif_holds(key[0]):
                out.append((m.start(), 4, key.end()))
        return sorted(out)


def scan(docs: DataFrame) -> DataFrame:
    """(doc_id, spans): kind, start and end (exclusive) of each secret, by start, then kind."""

    def make():
        scanner = Scanner()
        kind = pa.list_(pa.struct([("kind", pa.string()), ("start", pa.int64()), ("end", pa.int64())]))

        def step(run):
            found = [[{"kind": KINDS[k], "start": a, "end": b} for a, k, b in scanner.spans(t or "")] for t in run.column("text").to_pylist()]
            return pa.RecordBatch.from_arrays([run.column("doc_id"), pa.array(found, kind)], ["doc_id", "spans"])

        return step

    return map_arrow(docs.select(F.col("doc_id").cast("long").alias("doc_id"), F.col("text").cast("string").alias("text")), make, f"doc_id long, spans {SPANS}")
