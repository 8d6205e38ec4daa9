"""Secret scans: patterns, and dictionary-primed zstandard novelty.

Patterns find assignments, access keys and long hexadecimal runs in whole texts. Beside them, strings that stand near a
sensitive word, before it or after, are weighed whole, with the lines they go on over: a zstandard compressor primed with identifiers and the surrounding text tells how many bytes
the string adds. Strings that stay nearly incompressible are reported, unless a pattern has them already.

Spans are code points, ends exclusive, of whole matches. Edge cases. Null and empty texts: no spans. Very long texts are
scanned whole, one at a time. Ties of start: kinds in the order listed. Repeated rows: each has its own result. No rows:
no rows. Extra columns are not read.
"""

from __future__ import annotations

import hashlib
import re
from collections.abc import Iterator

import pyarrow as pa
import pyarrow.compute as pc
import zstandard
from pyspark.sql import DataFrame
from pyspark.sql import functions as F

from attrloom.llm.common import read

#: Kinds in the order of listing, with the least length of the match or of a group.
KINDS = ("assign", "access", "hex", "novel")
ASSIGN = re.compile(r"""(password|passwd|secret|token|api_?key)["']?\x20*[:=]\x20*["']?([A-Za-z0-9+/_.=-]+)""", re.I | re.A)
ACCESS = re.compile(r"AKIA[A-Z0-9]+")
HEX = re.compile(r"[0-9a-f]+")
ASSIGN_LEAST, ACCESS_LEAST, HEX_LEAST = 12, 18, 16

#: Words that make a context sensitive, and the reach of a context on both sides of a word.
SENSITIVE = re.compile(r"password|passwd|passphrase|pwd|secret|token|api[\s_-]*key|credential|bearer|private[\s_-]*key|access[\s_-]*key|auth[\s_-]*key", re.I | re.A)
REACH, AROUND = 48, 256
LEAST = 16
CANDIDATE = re.compile(r"[A-Za-z0-9+/_=-]{16,}")
#: The next line, where a string is all of it.
NEXT_LINE = re.compile(r"[ \t]*\\?\r?\n[ \t]*([A-Za-z0-9+/_=-]+)(?=[ \t]*\\?(?:\r?\n|\Z))")
#: Marginal compressed bytes a character, from which a string counts as incompressible.
NOVELTY = 0.6
IDENTIFIERS = (
    b"password passwd passphrase secret token api_key apikey access_key private_key public_key credential bearer authorization config settings "
    b"username user_name user_id client_id client_secret session_id request response connection database hostname localhost port timeout buffer "
    b"def class return import from self None True False function const let var public static void string int float double boolean null this new "
    b"example placeholder changeme your_token_here your_password_here xxxxxxxxxxxxxxxx 0123456789abcdef abcdefghijklmnopqrstuvwxyz "
    b"ABCDEFGHIJKLMNOPQRSTUVWXYZ 0000000000000000 1111111111111111 https://www.example.com/index.html "
)
#: No text without a match of this has a span; RE2 reads it in one pass over a whole column.
MAY_HAVE = r"(?i:pass|pwd|secret|token|key|credential|bearer)|AKIA|[0-9a-f]{16}"


class Novelty:
    """Bytes that a string adds to its surroundings, when both are compressed after the dictionary, in one stream with it:
    so its statistics of letters prime the compressor too, and short words of a language aren't kept as they are."""

    def __init__(self, dictionary: bytes = IDENTIFIERS) -> None:
        self.dictionary = dictionary
        self.compress = zstandard.ZstdCompressor(level=9, write_checksum=False, write_content_size=False).compress

    def marginal(self, text: str, start: int, end: int) -> int:
        around = self.dictionary + (text[max(0, start - AROUND) : start] + text[end : end + AROUND]).encode()
        return len(self.compress(around + text[start:end].encode())) - len(self.compress(around))


def base_spans(text: str) -> list[tuple[int, int, int]]:
    """``(start, kind, end)`` of the patterns."""
    out = [(m.start(), 0, m.end()) for m in ASSIGN.finditer(text) if m.end(2) - m.start(2) >= ASSIGN_LEAST]
    out += [(m.start(), 1, m.end()) for m in ACCESS.finditer(text) if m.end() - m.start() >= ACCESS_LEAST]
    out += [(m.start(), 2, m.end()) for m in HEX.finditer(text) if m.end() - m.start() >= HEX_LEAST]
    return sorted(out)


def candidates(text: str) -> Iterator[tuple[int, int]]:
    """Strings to their real ends: lines of equal width, and a shorter last one, are one string."""
    at = 0
    while m := CANDIDATE.search(text, at):
        at, width, lines = m.end(), len(m[0]), 1
        while n := NEXT_LINE.match(text, at):
            size = len(n[1])
            if size > width or (size < width and size < LEAST and lines == 1 and not n[1].endswith("=")):
                break
            at, lines = n.end(), lines + 1
            if size < width:
                break
        yield m.start(), at


def novel_spans(text: str, base: list[tuple[int, int, int]], novelty: Novelty) -> list[tuple[int, int, int]]:
    """Candidates near a sensitive word, on either side, that the compressor can't shorten; a pattern's match is left to
    the pattern. Texts without a sensitive word cost nothing more here."""
    words = [m.span() for m in SENSITIVE.finditer(text)]
    if not words:
        return []
    out, k = [], 0
    for start, end in candidates(text):
        while k < len(words) and words[k][1] < start - REACH:
            k += 1
        if k == len(words):
            break
        if words[k][0] > end + REACH:
            continue
        # a name that the string begins with is not part of it
        for w in words[k:]:
            if w[0] - start >= LEAST or w[0] >= end:
                break
            start = max(start, w[1])
        left, seen = end - start, start
        for s, _, e in base:
            if s < end and e > seen:
                left, seen = left - (min(e, end) - max(s, seen)), min(e, end)
        if left >= LEAST and novelty.marginal(text, start, end) >= NOVELTY * (end - start):
            out.append((start, 3, end))
    return out


def scan(text: str, novelty: Novelty) -> tuple[list[tuple[int, int, int]], list[tuple[int, int, int]]]:
    base = base_spans(text)
    return base, sorted(base + novel_spans(text, base, novelty))


def listed(spans: list[tuple[int, int, int]]) -> str:
    return ",".join(f"{KINDS[k]}:{s}:{e}" for s, k, e in spans)


SCHEMA = "doc_id long, n_assign long, n_access long, n_hex long, base_sha256 string, spans string, n_novel long"
_CLEAN = (0, 0, 0, hashlib.sha256(b"").hexdigest(), "", 0)


def _scanned(batches: Iterator[pa.RecordBatch]) -> Iterator[pa.RecordBatch]:
    novelty = Novelty()
    for batch in batches:
        text = batch.column(1)
        may = pc.fill_null(pc.match_substring_regex(text, MAY_HAVE), False)
        rows = [_CLEAN] * batch.num_rows
        for i in pc.indices_nonzero(may).to_pylist():
            base, spans = scan(text[i].as_py(), novelty)
            if spans:
                n = [sum(k == kind for _, k, _ in spans) for kind in range(4)]
                rows[i] = (*n[:3], hashlib.sha256(listed(base).encode()).hexdigest(), listed(spans), n[3])
        columns = list(zip(*rows, strict=True)) if rows else [[]] * 6
        kinds = [pa.int64(), pa.int64(), pa.int64(), pa.string(), pa.string(), pa.int64()]
        yield pa.RecordBatch.from_arrays([batch.column(0), *(pa.array(c, k) for c, k in zip(columns, kinds, strict=True))], names=[f.split()[0] for f in SCHEMA.split(", ")])


def scanned(docs: DataFrame, text: str = "text", key: str = "doc_id") -> DataFrame:
    return docs.select(F.col(key).cast("long").alias("doc_id"), F.col(text).alias("text")).mapInArrow(_scanned, SCHEMA)


def query(spark, sf_dir: str) -> DataFrame:
    return scanned(read(spark, sf_dir, "documents"))
