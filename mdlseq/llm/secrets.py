"""Secret scans through nested encodings.

Every text is scanned for three kinds of secrets.  A worklist then unwraps encoded stretches - percent
escapes, Unicode escapes, base64, and zlib or gzip data inside base64 - layer by layer until nothing new
appears, scans each stretch alone and in its place in the text, and maps every find back to the part of the
original text that holds it.
"""

from __future__ import annotations

import base64
import hashlib
import re
import urllib.parse
import zlib
from collections.abc import Iterator

import numpy as np
import pandas as pd
from pyspark.sql import DataFrame, SparkSession
from pyspark.sql import functions as F
from pyspark.sql.functions import pandas_udf

from mdlseq.llm.common import table, text_or_empty

KINDS = ("assign", "access", "hex")
# The three kinds of secrets.
ASSIGN = re.compile(r"""((?ai:password|passwd|secret|token|api_?key))["']?\x20*[:=]\x20*["']?([A-Za-z0-9+/_.=-]+)""")
ACCESS = re.compile(r"AKIA[A-Z0-9]+")
HEX = re.compile(r"[0-9a-f]{24,}")
WORDS = ("password", "passwd", "secret", "token", "apikey", "api_key")

PERCENT = re.compile(r"(?<![^\s%])[^\s%]*+(?:%[0-9A-Fa-f]{2}[^\s%]*+)+")
ESCAPES = re.compile(r"(?<![^\s\\])[^\s\\]*+(?:\\(?:u[0-9A-Fa-f]{4}|u\{[0-9A-Fa-f]{1,6}\}|x[0-9A-Fa-f]{2})[^\s\\]*+)+")
ONE_ESCAPE = re.compile(r"\\(?:u([0-9A-Fa-f]{4})|u\{([0-9A-Fa-f]{1,6})\}|x([0-9A-Fa-f]{2}))")
BASE64 = re.compile(r"(?<![A-Za-z0-9+/_-])[A-Za-z0-9+/_-]{16,}+={0,2}")
WRAPPED = re.compile(r"(?<![A-Za-z0-9+/_-])[A-Za-z0-9+/_-]{16,}+(?:\r?\n[ \t]*+[A-Za-z0-9+/_-]++)++={0,2}")
STARTS = re.compile(r"(?<=[+/_-])[A-Za-z0-9]")
PACKED = re.compile(r"(?<=[+/_-])(?:H4sI|e[AFJNV])")
INFLATED = 64_000_000
SCHEMA = "struct<n_assign:long,n_access:long,n_hex:long,base_sha256:string,spans:string,layers:long>"

READABLE = np.array([32 <= c < 127 or c in (9, 10, 13) for c in range(256)])

Span = tuple[int, int, int]
Stretch = tuple[int, int, str, bool]
Layer = tuple[str, np.ndarray, np.ndarray]


def scan(text: str) -> list[Span]:
    """(start, kind, end) of the secrets of one layer; for each kind leftmost and without overlaps."""
    found = []
    low = text.lower()
    if any(w in low for w in WORDS):
        found += [(m.start(), 0, m.end()) for m in ASSIGN.finditer(text) if len(m[2]) >= 6]
    if "AKIA" in text:
        found += [(m.start(), 1, m.end()) for m in ACCESS.finditer(text) if len(m[0]) >= 20]
    return found + [(m.start(), 2, m.end()) for m in HEX.finditer(text)]


def _printable(raw: bytes) -> str | None:
    try:
        text = raw.decode("utf-8")
    except UnicodeDecodeError:
        return None
    return text if text and all(c.isprintable() or c in "\t\n\r" for c in text) else None


def _inflate(raw: bytes) -> bytes | None:
    """zlib and gzip data in full; None where it is neither or would exceed ``INFLATED`` bytes."""
    if not (raw[:2] == b"\x1f\x8b" or raw[:1] == b"\x78"):
        return None
    try:
        machine = zlib.decompressobj(wbits=47)
        out = machine.decompress(raw, INFLATED)
    except zlib.error:
        return None
    return out if machine.eof else None


def _decode(body: str) -> bytes:
    """The bytes of base64 characters of either alphabet; a last character that holds no byte is left out."""
    body = body[:-1] if len(body) % 4 == 1 else body
    return base64.b64decode(body.replace("-", "+").replace("_", "/") + "=" * (-len(body) % 4))


def _unwrap_base64(body: str, at: int, end: int) -> Iterator[Stretch]:
    """The stretches of one run of base64 characters from ``at`` to ``end``.

    A run that is text from its first character is one stretch.  Else text may begin anywhere, out of step:
    the run is decoded in all four steps, and from each separator in it where what follows is readable.
    """
    for skip in (0, *(m.start() for m in PACKED.finditer(body))):
        packed = _inflate(_decode(body[skip:]))
        if packed is not None:
            plain = packed.decode("utf-8", "replace")
            yield at + skip, end, plain, _printable(packed) is not None
            if not skip:
                return
    plain = _printable(_decode(body))
    if plain is not None:
        yield at, end, plain, True
        return
    starts = [0, *(m.start() for m in STARTS.finditer(body))]
    for step in range(4):
        raw = _decode(body[step:])
        yield at, end, raw.decode("utf-8", "replace"), False
        good = np.concatenate([[0], np.cumsum(READABLE[np.frombuffer(raw, dtype=np.uint8)])])
        for start in starts:
            cut = (start - step) * 3 // 4
            if start % 4 == step and len(raw) - cut >= 4 and 4 * (good[-1] - good[cut]) >= 3 * (len(raw) - cut):
                yield at + start, end, raw[cut:].decode("utf-8", "replace"), True
                break


def unwrap(text: str) -> Iterator[list[Stretch]]:
    """For each kind of encoding, the stretches (start, end, decoded text, readable) of one layer."""
    if "%" in text:
        yield [(m.start(), m.end(), urllib.parse.unquote(m[0], errors="replace"), True) for m in PERCENT.finditer(text)]
    if "\\u" in text or "\\x" in text:
        found = []
        for m in ESCAPES.finditer(text):
            points = ONE_ESCAPE.sub(lambda e: chr(min(int(e[1] or e[2] or e[3], 16), 0x10FFFF)), m[0])
            found.append((m.start(), m.end(), points.encode("utf-16", "surrogatepass").decode("utf-16", "replace"), True))
        yield found
    yield [x for m in BASE64.finditer(text) for x in _unwrap_base64(m[0].rstrip("="), m.start(), m.end())]
    if "\n" in text:
        yield [x for m in WRAPPED.finditer(text) for x in _unwrap_wrapped(m)]


def _unwrap_wrapped(m: re.Match) -> Iterator[Stretch]:
    """The stretches of a run over several lines; one that begins inside the run is mapped to all of it."""
    body = "".join(m[0].split()).rstrip("=")
    for start, end, plain, readable in _unwrap_base64(body, 0, len(body)):
        yield m.start(), m.end(), plain, readable and start == 0


def _in_place(text: str, lo: np.ndarray, hi: np.ndarray, stretches: list[Stretch]) -> Iterator[Layer]:
    """``text`` with the readable stretches of one kind decoded where they stand; what overlaps takes turns."""
    left = sorted(x[:3] for x in stretches if x[3] and x[2] != text[x[0] : x[1]])
    while left:
        later, parts, lows, highs, done = [], [], [], [], 0
        for start, end, plain in left:
            if start < done:
                later.append((start, end, plain))
                continue
            parts += [text[done:start], plain]
            lows += [lo[done:start], np.full(len(plain), lo[start:end].min())]
            highs += [hi[done:start], np.full(len(plain), hi[start:end].max())]
            done = end
        yield "".join([*parts, text[done:]]), np.concatenate([*lows, lo[done:]]), np.concatenate([*highs, hi[done:]])
        left = later


def _mark(text: str) -> bytes:
    return hashlib.sha256(text.encode("utf-8", "surrogatepass")).digest()


def find_secrets(text: str) -> tuple[list[Span], list[Span], int]:
    """(spans of the text itself, all spans, number of decoded layers), spans as (start, kind, end) in code
    points of ``text``.

    A layer is a decoded stretch; what lies in it belongs to the outermost stretch that it came from.  The
    work ends at the fixpoint: each (stretch, content) is handled once, so cycles end too.  The whole text
    is scanned as well with stretches decoded in place, so that a key and its value need not be encoded
    together; such a find covers the stretches that it touches.
    """
    base = scan(text)
    every, seen = set(base), set()
    first = list(unwrap(text))
    work = [(start, end, plain) for found in first for start, end, plain, _ in found if plain != text[start:end]]
    while work:
        start, end, layer = work.pop()
        mark = (start, end, _mark(layer))
        if mark in seen:
            continue
        seen.add(mark)
        every.update((start, kind, end) for _, kind, _ in scan(layer))
        work.extend((start, end, plain) for found in unwrap(layer) for _, _, plain, _ in found if plain != layer)
    if not any(readable for found in first for *_, readable in found):
        return base, sorted(every), len(seen)
    places = np.arange(len(text) + 1)
    whole, known = [(text, places[:-1], places[1:])], {_mark(text)}
    while whole:
        now, lo, hi = whole.pop()
        for found in first if now is text else unwrap(now):
            for layer in _in_place(now, lo, hi, found):
                mark = _mark(layer[0])
                if mark not in known:
                    known.add(mark)
                    whole.append(layer)
                    every.update((int(layer[1][s:e].min()), kind, int(layer[2][s:e].max())) for s, kind, e in scan(layer[0]))
    return base, sorted(every), len(seen)


def span_list(spans: list[Span]) -> str:
    return ",".join(f"{KINDS[kind]}:{start}:{end}" for start, kind, end in sorted(spans))


def _scan_texts(frames: Iterator[pd.Series]) -> Iterator[pd.DataFrame]:
    for texts in frames:
        rows = []
        for text in texts:
            base, every, layers = find_secrets(text)
            counts = [sum(kind == k for _, kind, _ in base) for k in range(3)]
            rows.append((*counts, hashlib.sha256(span_list(base).encode()).hexdigest(), span_list(every), layers))
        yield pd.DataFrame(rows, columns=["n_assign", "n_access", "n_hex", "base_sha256", "spans", "layers"])


def _mask_texts(texts: pd.Series) -> pd.Series:
    """The texts with every find replaced by its kind in brackets; overlapping finds are replaced as one."""
    out = []
    for text in texts:
        if text is None:
            out.append(None)
            continue
        done, parts = 0, []
        for start, kind, end in find_secrets(text)[1]:
            if start >= done:
                parts += [text[done:start], f"[{KINDS[kind]}]"]
            done = max(done, end)
        out.append("".join([*parts, text[done:]]))
    return pd.Series(out, dtype=object)


def find_in_documents(docs: DataFrame, text: str = "text") -> DataFrame:
    """``docs`` with ``n_assign``, ``n_access``, ``n_hex`` (finds in the text itself), ``base_sha256`` (of
    their list), ``spans`` (all finds, those in decoded layers too) and ``layers`` (decoded stretches).

    Null texts count as empty and hold nothing; each row stands alone, so ties, repeats and other columns
    change nothing; columns of the new names are replaced.  Compressed data that would exceed 64 MB is left
    packed, as a guard against bombs.
    """
    clash = [c for c in ("n_assign", "n_access", "n_hex", "base_sha256", "spans", "layers") if c in docs.columns]
    return docs.withColumn("_found", pandas_udf(_scan_texts, SCHEMA)(text_or_empty(text))).drop(*clash).select("*", "_found.*").drop("_found")


def mask_documents(docs: DataFrame, text: str = "text") -> DataFrame:
    """``docs`` with every secret in ``text`` masked; null texts stay null."""
    return docs.withColumn(text, pandas_udf(_mask_texts, "string")(F.col(text)))


def op6_recursive_secret_scan(spark: SparkSession, sf_dir: str) -> DataFrame:
    """Secrets of every document, in the text and in nested encodings."""
    return find_in_documents(table(spark, sf_dir, "documents").select("doc_id", "text")).drop("text")
