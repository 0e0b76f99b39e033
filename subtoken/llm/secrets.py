"""Secret scans with a recursive decoding worklist.

A text is a layer. Each layer is scanned for secrets and for encoded runs: percent escapes, Unicode and hexadecimal
escapes, and base64 (plain or for URLs, also wrapped over lines). A run that doesn't decode as a whole is decoded at
each of its four alignments, so that base64 glued to a path or a dash is found, and so is text beside bytes that aren't
text. Bytes that any of these give are opened as gzip, zlib, bz2 or xz data, all members, as often as that is what
they hold. Every decoded run is a new layer on the
worklist, with a map from its characters to the original ones, until nothing new decodes. A layer whose content
was seen before in the document is not opened again, so layers that decode to themselves end. Findings of inner
layers are reported at the original characters they came from, as kind@outermost-to-innermost encoding, unless the
text itself shows the same kind at the same place.

Null text is empty. Decoded data of one document is limited to `most_decoded` characters, against archives that expand
without end: the layer that meets the limit is scanned up to it, and the document says so in `cut_short`. Rows are
judged one by one: repeated rows and null keys keep a row each, an empty table gives an empty one, and columns other
than key and text are not read, whatever their names.
"""

from __future__ import annotations

import base64
import bz2
import hashlib
import lzma
import re
import zlib
from collections import deque

import numpy as np
import pyarrow as pa
from pyspark.sql import DataFrame
from pyspark.sql import functions as F

from subtoken.llm import common
from subtoken.llm.words import text_buffers

#: The kinds of the contract, in their order.
KINDS = ("assign", "access", "hex")
ASSIGN = re.compile(r"""(password|passwd|secret|token|api_?key)["']?\x20*[:=]\x20*["']?([A-Za-z0-9+/_.=-]+)""", re.IGNORECASE | re.ASCII)
ACCESS = re.compile(r"AKIA[A-Z0-9]+")
HEX = re.compile(r"[0-9a-f]{24,}")
WORDS = (b"password", b"passwd", b"secret", b"token", b"apikey", b"api_key")

PERCENT = re.compile(r"%[0-9A-Fa-f]{2}")
ESCAPE = re.compile(r"\\u\{[0-9A-Fa-f]{1,6}\}|\\u[0-9A-Fa-f]{4}|\\U[0-9A-Fa-f]{8}|\\x[0-9A-Fa-f]{2}|&#[xX][0-9A-Fa-f]{1,6};|&#[0-9]{1,7};")
BASE64 = re.compile(r"[A-Za-z0-9+/_-]{16,}={0,2}")
WRAPPED = re.compile(r"(?<![A-Za-z0-9+/_-])[A-Za-z0-9+/_-]++(?:\r?\n[ \t]*[A-Za-z0-9+/_-]++)++={0,2}")
PIECE = re.compile(r"[A-Za-z0-9+/_-]+")
READABLE = re.compile(rb"(?:[\t\n\r\x20-\x7e]|[\xc2-\xdf][\x80-\xbf]|[\xe0-\xef][\x80-\xbf]{2}|[\xf0-\xf4][\x80-\xbf]{3}){8,}+")
MAGIC = re.compile(rb"\x1f\x8b\x08|BZh[1-9]|\xfd7zXZ\x00|x[\x01\x5e\x9c\xda]")


def _table(members: bytes) -> bytes:
    return bytes(120 if x in members else 32 for x in range(256))


_HEX_RUN = _table(b"0123456789abcdef")
_B64_RUN = _table(b"ABCDEFGHIJKLMNOPQRSTUVWXYZabcdefghijklmnopqrstuvwxyz0123456789+/_-")


def base_spans(text: str) -> list[tuple[int, int, int]]:
    """(start, kind's number, end) of the secrets that a text shows."""
    out = [(m.start(), 0, m.end()) for m in ASSIGN.finditer(text) if len(m[2]) >= 6]
    out += [(m.start(), 1, m.end()) for m in ACCESS.finditer(text) if m.end() - m.start() >= 20]
    return out + [(m.start(), 2, m.end()) for m in HEX.finditer(text)]


class Layer:
    """Decoded text with the original start and end of each of its characters."""

    __slots__ = ("end", "path", "start", "text")

    def __init__(self, text: str, start, end, path: tuple[str, ...]) -> None:
        self.text, self.start, self.end, self.path = text, start, end, path


def _readable(data: bytes) -> str | None:
    try:
        text = data.decode("utf-8")
    except UnicodeDecodeError:
        return None
    bad = sum(1 for c in text if c < " " and c not in "\t\n\r" or c == "\x7f")
    return text if text and bad == 0 else None


def _byte_map(text: str, starts: np.ndarray, ends: np.ndarray) -> tuple[np.ndarray, np.ndarray]:
    """Per-character maps from per-byte ones of the text's UTF-8."""
    lengths = np.array([len(c.encode("utf-8", "surrogatepass")) for c in text], np.int64)
    last = np.cumsum(lengths)
    return starts[last - lengths], ends[last - 1]


def _opener(data: bytes):
    """The codec that data says it is of, and what makes its decompressors."""
    if data[:2] == b"\x1f\x8b":
        return "gzip", lambda: zlib.decompressobj(31)
    if data[:1] == b"\x78" and len(data) > 2 and (data[0] * 256 + data[1]) % 31 == 0:
        return "zlib", zlib.decompressobj
    if data[:3] == b"BZh":
        return "bz2", bz2.BZ2Decompressor
    if data[:6] == b"\xfd7zXZ\x00":
        return "xz", lambda: lzma.LZMADecompressor(memlimit=1 << 27)
    return None


def _inflate(data: bytes, most: int) -> tuple[str, bytes, bytes] | None:
    """The codec, at most `most` + 1 bytes of decompressed data of all members, and what follows them."""
    name, out = None, bytearray()
    while (found := _opener(data)) and name in (None, found[0]) and len(out) <= most:
        try:
            one = found[1]()
            more = one.decompress(data, most + 1 - len(out))
        except (zlib.error, OSError, EOFError, lzma.LZMAError, ValueError):
            break
        name = found[0]
        out += more
        data = one.unused_data.lstrip(b"\0") if one.eof else b""
    return (name, bytes(out), data) if name else None


class Opened:
    """Opens compressed data, inner ones too, each content once, within what is left of the document's limit."""

    def __init__(self, most: int) -> None:
        self.left, self.cut, self.seen = most, False, set()

    def __call__(self, data: bytes, lo: int, hi: int, path: tuple[str, ...]) -> list[Layer] | None:
        """Layers of the text in compressed data; None where it isn't any."""
        work, out, any_found = deque([(data, path)]), [], False
        while work:
            data, path = work.popleft()
            digest = hashlib.sha256(data).digest()
            if digest in self.seen:
                any_found = True
                continue
            if (packed := _inflate(data, self.left)) is None:
                if any_found and (text := data.decode("utf-8", "replace")):
                    out.append(Layer(text, np.full(len(text), lo), np.full(len(text), hi), path))
                continue
            self.seen.add(digest)
            any_found = True
            name, raw, rest = packed
            if len(raw) > self.left:
                self.cut, raw = True, raw[: self.left]
            self.left -= len(raw)
            if raw:
                work.append((raw, (*path, name)))
            if rest and _opener(rest):
                work.append((rest, path))
        return out if any_found else None

    def inside(self, data: bytes, first: np.ndarray, last: np.ndarray, path: tuple[str, ...]) -> list[Layer]:
        """Layers of compressed data that starts anywhere in bytes with the original places of each."""
        out = []
        for m in MAGIC.finditer(data):
            at = m.start()
            if _inflate(data[at : at + 256], 256) is not None:  # most chance magic ends here, without a copy of the rest
                out += self(data[at:], int(first[at]), int(last[-1]), path) or ()
        return out


def _escaped(layer: Layer, pattern: re.Pattern, name: str, opened: Opened):
    """New layers from the lines that have escapes: the line with all of them decoded, and compressed data in its bytes."""
    text, done = layer.text, -1
    for hit in pattern.finditer(text):
        if hit.start() < done:
            continue
        lo, hi = text.rfind("\n", 0, hit.start()) + 1, text.find("\n", hit.end())
        hi = done = len(text) if hi < 0 else hi
        data, starts, ends, at = bytearray(), [], [], lo
        for m in [*pattern.finditer(text, lo, hi), None]:
            plain = text[at : m.start() if m else hi]
            for k, c in enumerate(plain, at):
                raw = c.encode("utf-8", "surrogatepass")
                data += raw
                starts += [k] * len(raw)
                ends += [k] * len(raw)
            if m is None:
                break
            x = m[0]
            if x[0] == "%":
                raw = bytes([int(x[1:], 16)])
            else:
                digits = x.strip("\\uUx{}&#X;")
                code = int(digits, 10 if x[0] == "&" and x[2] not in "xX" else 16)
                raw = chr(code).encode("utf-8", "surrogatepass") if code < 0x110000 else x.encode()
            data += raw
            starts += [m.start()] * len(raw)
            ends += [m.end() - 1] * len(raw)
            at = m.end()
        raw = bytes(data)
        try:
            decoded = raw.decode("utf-8", "surrogatepass")
        except UnicodeDecodeError:
            decoded = raw.decode("latin-1")
            s, e = np.array(starts), np.array(ends)
        else:
            s, e = _byte_map(decoded, np.array(starts), np.array(ends))
        yield Layer(decoded, layer.start[s], layer.end[e], (*layer.path, name))
        if name == "url":
            yield from opened.inside(raw, layer.start[np.array(starts)], layer.end[np.array(ends)], (*layer.path, name))
        else:  # an escape is a byte; what can't be one ends the data
            for m in re.finditer(r"[\x00-\xff]+", decoded):
                yield from opened.inside(m[0].encode("latin-1"), layer.start[s[m.start() : m.end()]], layer.end[e[m.start() : m.end()]], (*layer.path, name))


def _runs(text: str):
    """Base64 runs as places of their characters: those of a line, and those wrapped over lines."""
    for m in BASE64.finditer(text):
        yield np.arange(m.start(), m.start() + len(m[0].rstrip("=")))
    for m in WRAPPED.finditer(text):
        pieces = [(x.start(), x.end()) for x in PIECE.finditer(text, m.start(), m.end())]
        sizes = [b - a for a, b in pieces]
        tried, i = {(0, len(pieces))}, 0
        while i < len(pieces):  # lines of one length, with the shorter ones around them or without
            j = i + 1
            while j < len(pieces) and sizes[j] == sizes[i]:
                j += 1
            tried |= {(a, b) for a in (max(0, i - 1), i) for b in (j, min(j + 1, len(pieces)))}
            i = j
        for a, b in sorted(tried, key=lambda x: (x[0] - x[1], x)):
            if b - a > 1 and sum(sizes[a:b]) >= 16:
                yield np.concatenate([np.arange(x, y) for x, y in pieces[a:b]])


def _aligned(run: str, place: np.ndarray, layer: Layer, opened: Opened):
    """Layers of readable stretches and compressed data in a run that is base64 only in parts, by its four alignments."""
    path = (*layer.path, "base64")
    for k in range(4):
        data = base64.b64decode(run[k:] + "A" * (-(len(run) - k) % 4))[: (len(run) - k) * 6 // 8]
        at = np.arange(len(data))
        first, last = place[k + at * 8 // 6], place[k + (at * 8 + 7) // 6]
        for m in READABLE.finditer(data):
            if text := _readable(m[0]):
                s, e = _byte_map(text, first[m.start() : m.end()], last[m.start() : m.end()])
                yield Layer(text, layer.start[s], layer.end[e], path)
        yield from opened.inside(data, layer.start[first], layer.end[last], path)


def _based(layer: Layer, opened: Opened):
    for place in _runs(layer.text):
        begin, n = int(place[0]), len(place)
        run = layer.text[begin : begin + n] if place[-1] - begin == n - 1 else "".join([layer.text[k] for k in place.tolist()])
        run = run.replace("-", "+").replace("_", "/")
        if n % 4 != 1:
            data = base64.b64decode(run + "=" * (-n % 4))
            found = opened(data, int(layer.start[begin]), int(layer.end[place[-1]]), (*layer.path, "base64"))
            if found is not None:
                yield from found
                continue
            if text := _readable(data):
                at = np.arange(len(data))
                s, e = _byte_map(text, place[at * 8 // 6], place[(at * 8 + 7) // 6])
                yield Layer(text, layer.start[s], layer.end[e], (*layer.path, "base64"))
                continue
        yield from _aligned(run, place, layer, opened)


def scan(text: str, most_decoded: int = 1 << 26) -> tuple[list[tuple[int, int, int]], list[tuple[int, str, int]], int, bool]:
    """(spans that the text shows, spans of inner layers, layers opened, whether the limit was met)."""
    shown = base_spans(text)
    known = {(KINDS[k], s, e) for s, k, e in shown}
    at = np.arange(len(text))
    work, seen = deque([Layer(text, at, at, ())]), {hashlib.sha256(text.encode("utf-8", "surrogatepass")).digest()}
    hidden, layers, left, opened = [], 0, most_decoded, Opened(most_decoded)
    cut = False
    while work:
        layer = work.popleft()
        if layer.path:
            layers += 1
            for s, k, e in base_spans(layer.text):
                span = (KINDS[k], int(layer.start[s]), int(layer.end[e - 1]) + 1)
                if span not in known:
                    known.add(span)
                    hidden.append((span[1], f"{span[0]}@{'.'.join(layer.path)}", span[2]))
        found = [x for p, n in ((PERCENT, "url"), (ESCAPE, "unicode")) for x in _escaped(layer, p, n, opened)]
        for new in [*found, *_based(layer, opened)]:
            digest = hashlib.sha256(new.text.encode("utf-8", "surrogatepass")).digest()
            if digest in seen or new.text == layer.text:
                continue
            seen.add(digest)
            if len(new.text) > left:
                cut, new = True, Layer(new.text[:left], new.start[:left], new.end[:left], new.path)
            left -= len(new.text)
            work.append(new)
    return shown, sorted(hidden), layers, cut or opened.cut


def _digest(items) -> str:
    return ",".join(f"{k}:{s}:{e}" for s, k, e in items)


def _work(batches):
    empty = hashlib.sha256(b"").hexdigest()
    for batch in batches:
        raw, bounds = text_buffers(batch.column(1))
        out = []
        for lo, hi in zip(bounds[:-1], bounds[1:], strict=True):
            data = raw[lo:hi].tobytes()
            low = data.lower()
            if not (any(w in low for w in WORDS) or b"AKIA" in data or b"%" in data or b"\\" in data or b"&#" in data or b"x" * 24 in data.translate(_HEX_RUN) or b"x" * 16 in data.translate(_B64_RUN, b"\r\n")):
                out.append((0, 0, 0, empty, "", 0, 0, False))
                continue
            shown, hidden, layers, cut = scan(data.decode("utf-8", "surrogatepass"))
            named = [(s, KINDS[k], e) for s, k, e in sorted(shown)]
            order = {k: i for i, k in enumerate(KINDS)}
            both = sorted([*named, *hidden], key=lambda x: (x[0], order.get(x[1], 3), x[1], x[2]))
            count = [sum(1 for x in shown if x[1] == k) for k in range(3)]
            out.append((*count, hashlib.sha256(_digest(named).encode()).hexdigest(), _digest(both), len(hidden), layers, cut))
        kinds = [pa.int64()] * 3 + [pa.string()] * 2 + [pa.int64()] * 2 + [pa.bool_()]
        columns = list(zip(*out, strict=True)) or [[]] * 8
        yield pa.RecordBatch.from_arrays([batch.column(0), *(pa.array(c, t) for c, t in zip(columns, kinds, strict=True))], ["key", "n_assign", "n_access", "n_hex", "base_sha256", "spans", "n_hidden", "n_layers", "cut_short"])


def find_secrets(docs: DataFrame, key: str = "doc_id", text: str = "text") -> DataFrame:
    """A row per document row: counts of the shown secrets by kind, the digest of their spans, and all spans with those of inner layers. Map-only; extra columns are ignored."""
    common.ship(docs.sparkSession)
    own = docs.select(F.col(f"`{key}`").alias("key"), F.col(f"`{text}`").cast("string").alias("text"))
    found = own.mapInArrow(_work, f"key {own.schema['key'].dataType.simpleString()}, n_assign long, n_access long, n_hex long, base_sha256 string, spans string, n_hidden long, n_layers long, cut_short boolean")
    return found.withColumnRenamed("key", key)
