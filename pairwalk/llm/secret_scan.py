"""Secrets in text: three fixed shapes, and strings that a primed compressor cannot shorten.

Base kinds, leftmost and non-overlapping each: ``assign`` (a name such as
password or token, a sign, a value of six characters or more), ``access`` (an
access-key id of 20 characters or more) and ``hex`` (24 or more hexadecimal
digits). The method adds ``novel``: a candidate string with a
sensitive word shortly before it, on its line or an earlier one, is compressed by zstandard together with the
text around it, with a dictionary of common identifiers; the bytes that it
adds for each of its characters are its novelty, overhead included. Random strings add 0.8 to
1.0 in letters of both cases, from 0.6 in hexadecimal digits; names that occur around it or are made of words
of the dictionary mostly add less, and repeats next to nothing. ``NOVEL`` is the limit by alphabet. A candidate has
16 characters or more, a letter and a digit, and starts within ``REACH`` characters after the word. The body of a private key block, up to its closing marker, is one such
span. Candidates inside a base span are not reported again.

Spans are (kind, start, end) in code points, end exclusive, ordered by start and
then by kind as listed above. A null text is empty and has none.
"""

from __future__ import annotations

import hashlib
import re
import sys

import pyarrow as pa
import zstandard
from pyspark.sql import DataFrame
from pyspark.sql import functions as F

from . import textnum
from .common import shipped, text_of

shipped(textnum)
shipped(sys.modules[__name__])

# The shapes of the base kinds.
ASSIGN = r"""(?ai:password|passwd|secret|token|api_?key)["']?\x20*[:=]\x20*["']?([A-Za-z0-9+/_.=-]+)"""
ACCESS = r"AKIA[A-Z0-9]+"
HEX = r"[0-9a-f]{24,}"
KINDS = ("assign", "access", "hex", "novel")

HINTS = ("password", "passwd", "secret", "token", "apikey", "api_key")
CONTEXT = r"(?ai:passphrase|password|passwd|pwd|secret|token|api[ _-]?key|private[ _-]?key|access[ _-]?key|credential|authorization|bearer|signature)"
BLOCK = r"-----BEGIN [A-Z0-9 ]*PRIVATE KEY(?: BLOCK)?-----\s*((?:(?!-----BEGIN )[\s\S])*?(?=\s*-----END )|[A-Za-z0-9+/=\s]*)"
CANDIDATE = r"[A-Za-z0-9+/_=-]{16,}"
REACH, AROUND = 48, 512  # characters: from the word to the string, and compressed on either side
NOVEL = {"hex": 0.60, "one case": 0.68, "mixed": 0.77}  # bytes a character that strings of each alphabet must add
IDENTIFIERS = " ".join(
    "access account address algorithm api application authentication authorization base64 bearer certificate client code config configuration connection content cookie credential data database default description digest document encoding environment error example expires file format function header identifier import index input issuer key length license local login message method module name number object option output package parameter passphrase password path payload permission private protocol provider public query random redirect refresh request resource response result return scope secret security server service session signature source status string subject system table template text timeout token type update url user username value version".split()
).encode()


def alphabet(candidate: str) -> str:
    if re.fullmatch("[0-9a-fA-F]+", candidate):
        return "hex"
    return "one case" if candidate in (candidate.lower(), candidate.upper()) else "mixed"


def scanner():
    """A function from a text to its spans; it holds compiled patterns and a compressor."""
    assign, access, hexes, context, candidate, block = (re.compile(p) for p in (ASSIGN, ACCESS, HEX, CONTEXT, CANDIDATE, BLOCK))
    squeeze = zstandard.ZstdCompressor(level=3, dict_data=zstandard.ZstdCompressionDict(IDENTIFIERS, dict_type=zstandard.DICT_TYPE_RAWCONTENT), write_checksum=False, write_content_size=False).compress

    def novelty(text: str, start: int, end: int) -> float:
        around = (text[max(0, start - AROUND) : start] + "\n" + text[end : end + AROUND]).encode()
        return (len(squeeze(around + text[start:end].encode())) - len(squeeze(around))) / (end - start)

    def spans(text: str) -> list[tuple[str, int, int]]:
        low = text.lower()
        found = []
        if any(h in low for h in HINTS):
            found += [("assign", *m.span()) for m in assign.finditer(text) if len(m[1]) >= 6]
        if "AKIA" in text:
            found += [("access", *m.span()) for m in access.finditer(text) if m.end() - m.start() >= 20]
        found += [("hex", *m.span()) for m in hexes.finditer(text)]
        if "PRIVATE KEY" in text:
            found += [("novel", m.start(1), m.start(1) + len(m[1].rstrip())) for m in block.finditer(text) if m[1].strip()]
        base, last = sorted(x[1:] for x in found), -1
        if "key" in low or "p" in low and any(h in low for h in ("passphrase", "pwd", "password", "passwd")) or any(h in low for h in ("secret", "token", "credential", "authorization", "bearer", "signature")):
            for m in context.finditer(text):
                for near in candidate.finditer(text, m.end(), m.end() + REACH + 16):
                    c = candidate.match(text, near.start())
                    s, e = c.span()
                    if s < last or any(a < e and s < b for a, b in base) or not (re.search("[0-9]", c[0]) and re.search("[A-Za-z]", c[0])):
                        continue
                    if novelty(text, s, e) >= NOVEL[alphabet(c[0])]:
                        found.append(("novel", s, e))
                        last = e
        return sorted(found, key=lambda x: (x[1], KINDS.index(x[0]), x[2]))

    return spans


def _texts(column: pa.Array):
    """The column's texts, few at once as Python strings; null stays."""
    for at in range(0, len(column), 256):
        yield from column.slice(at, 256).to_pylist()
    textnum.trim()


def _joined(spans) -> str:
    return ",".join(f"{k}:{a}:{b}" for k, a, b in spans)


def finder():
    """A column function: text to array of (kind, start, end)."""
    own: list = []

    @F.arrow_udf("array<struct<kind:string,start:int,end:int>>")
    def find(text: pa.Array) -> pa.Array:
        if not own:
            own.append(scanner())
        return pa.array([[{"kind": k, "start": a, "end": b} for k, a, b in own[0](t)] for t in _texts(text.fill_null(""))], pa.list_(pa.struct([("kind", pa.string()), ("start", pa.int32()), ("end", pa.int32())])))

    return find


def scan_documents(docs: DataFrame) -> DataFrame:
    """doc_id, counts of the base kinds, digest of the base spans, all spans as text, for every row."""
    own: list = []

    @F.arrow_udf("struct<n_assign:bigint,n_access:bigint,n_hex:bigint,base_sha256:string,spans:string,n_novel:bigint>")
    def scan(text: pa.Array) -> pa.Array:
        if not own:
            own.append(scanner())
        out = []
        for t in _texts(text.fill_null("")):
            spans = own[0](t)
            count = [sum(k == x[0] for x in spans) for k in KINDS]
            out.append((*count[:3], hashlib.sha256(_joined(x for x in spans if x[0] != "novel").encode()).hexdigest(), _joined(spans), count[3]))
        names, kinds = ["n_assign", "n_access", "n_hex", "base_sha256", "spans", "n_novel"], [pa.int64()] * 3 + [pa.string()] * 2 + [pa.int64()]
        return pa.StructArray.from_arrays([pa.array(c, k) for c, k in zip(zip(*out, strict=True) if out else [()] * 6, kinds, strict=True)], names)

    return docs.select("doc_id", scan(text_of()).alias("made")).select("doc_id", "made.*")


def redact(docs: DataFrame, mark: str = "[SECRET]") -> DataFrame:
    """``docs`` with every span replaced by ``mark``, and ``n_chars`` counted anew where it exists; all rows stay."""
    own: list = []

    @F.arrow_udf("string")
    def clean(text: pa.Array) -> pa.Array:
        if not own:
            own.append(scanner())
        out = []
        for t in _texts(text):
            if t:
                kept, at = [], 0
                for _, a, b in own[0](t):
                    if a >= at:
                        kept += [t[at:a], mark]
                    at = max(at, b)
                t = "".join(kept) + t[at:]
            out.append(t)
        return pa.array(out, pa.string())

    cleaned = docs.withColumn("text", clean("text"))
    return cleaned.withColumn("n_chars", F.length("text").cast(docs.schema["n_chars"].dataType)) if "n_chars" in docs.columns else cleaned
