"""Secret scans with a worklist of decoded layers.

A text is scanned as it is; then every layer that some code wraps (URL escapes,
Unicode and byte escapes, base64, compressed bytes) is unwrapped, scanned in the
same way and unwrapped again, until nothing new appears. A layer already seen at
the same place is not taken up again, which ends cycles; the same text wrapped at
another place is a layer of its own. Each layer knows for every character which
characters of the text it comes from, so a find in any depth is reported where
its wrapping stands in the text.

Decoded bytes are read as UTF-8 or else Latin-1, as wide text (two or four bytes a
character) where such text stands in them, and through every compressed stream
that begins anywhere in them, members that follow one another being one content.

Defined cases: null text is empty and has no finds; repeated rows are scanned
like any row; content that inflates beyond ``MAX_LAYER`` bytes is scanned in
pieces that overlap by half (``oversized`` counts such contents).
"""

from __future__ import annotations

import base64
import binascii
import bz2
import hashlib
import lzma
import re
import zlib

import numpy as np
import pyarrow as pa
from pyspark.sql import DataFrame
from pyspark.sql import functions as F

from . import common as C

KINDS = ("assign", "access", "hex")
# The patterns of the three kinds and their least lengths.
ASSIGN = re.compile(r"""(password|passwd|secret|token|api_?key)["']?\x20*[:=]\x20*["']?([A-Za-z0-9+/_.=-]+)""", re.I | re.A)
ACCESS = re.compile(r"AKIA[A-Z0-9]{14,}")
HEX = re.compile(r"[0-9a-f]{16,}")
ASSIGN_CHARS = 12

#: Bytes of inflated content that are scanned at once.
MAX_LAYER = 16 << 20
#: Bytes fed to a decompressor at once; what it gave before an error is kept.
_STEP = 4096
#: Shortest base64 run that is tried.
MIN_BASE64 = 16
_KEYS = ("passw", "secret", "token", "api_key", "apikey")
_URL = re.compile(r"(?:%[0-9A-Fa-f]{2})+")
_ESCAPE = re.compile(r"(?:\\u[0-9A-Fa-f]{4})+|\\U[0-9A-Fa-f]{8}|(?:\\x[0-9A-Fa-f]{2})+|&#(?:[0-9]{1,7}|[xX][0-9A-Fa-f]{1,6});")
#: Escapes of single bytes that stand beside the others in byte strings.
_SHORT = {"a": "\a", "b": "\b", "f": "\f", "n": "\n", "r": "\r", "t": "\t", "v": "\v", "0": "\0", "\\": "\\", "'": "'", '"': '"', "/": "/"}
_BYTE_ESCAPE = re.compile(_ESCAPE.pattern + r"""|\\[abfnrtv0\\'"/]""")
_BYTE_URL = re.compile(_URL.pattern + r"|\+")
_MAGIC = re.compile(rb"\x1f\x8b\x08|\x78[\x01\x5e\x9c\xda]|BZh[1-9]1AY&SY|\xfd7zXZ\x00|\x28\xb5\x2f\xfd")
#: Wide text, by where a character has its byte and how many bytes it has. Shorter
#: runs hold no find and nothing that wraps one.
_WIDE = [(re.compile(p % (n - 1)), at, n) for n in (2, 4) for p, at in ((rb"(?:[\t-\r -~]\x00{%d}){12,}", 0), (rb"(?:\x00{%d}[\t-\r -~]){12,}", n - 1))]
_BASE64 = re.compile(r"[A-Za-z0-9+/_-]{%d,}={0,2}" % MIN_BASE64)


def finds(text: str) -> list[tuple[int, int, int]]:
    """(start, end, kind) of the secrets that stand in a text, kinds by number."""
    out = []
    low = text.lower()
    if any(k in low for k in _KEYS):
        out += [(m.start(), m.end(), 0) for m in ASSIGN.finditer(text) if m.end(2) - m.start(2) >= ASSIGN_CHARS]
    if "AKIA" in text:
        out += [(m.start(), m.end(), 1) for m in ACCESS.finditer(text)]
    return out + [(m.start(), m.end(), 2) for m in HEX.finditer(text)]


def _member(raw: bytes, at: int):
    """What the compressed member that begins at a place gives, bit by bit;
    returns where it ends, and whether it is whole."""
    if raw[at] in (0x1F, 0x78):
        tool = zlib.decompressobj(47)
    elif raw[at] == 0x42:
        tool = bz2.BZ2Decompressor()
    elif raw[at] == 0xFD:
        tool = lzma.LZMADecompressor()
    else:
        import zstandard

        tool = zstandard.ZstdDecompressor().decompressobj()
    for here in range(at, len(raw), _STEP):
        data = raw[here : here + _STEP]
        rest = data
        try:
            while True:
                out = tool.decompress(rest, MAX_LAYER) if raw[at] != 0x28 else tool.decompress(rest)
                if out:
                    yield out
                if tool.eof:
                    return here + len(data) - len(tool.unused_data), True
                rest = tool.unconsumed_tail if raw[at] in (0x1F, 0x78) else b""
                if not rest and (raw[at] == 0x28 or not out if raw[at] in (0x1F, 0x78, 0x28) else tool.needs_input):
                    break
        except Exception:  # broken, or the bytes only looked like a compressed stream
            return here, False
    return len(raw), False


def _extent(raw: bytes, at: int) -> tuple[int, bool, bool]:
    """End of the members from a place on, whether they are whole, whether they give anything."""
    gives = False
    while True:
        member = _member(raw, at)
        try:
            while True:
                gives |= bool(next(member))
        except StopIteration as end:
            at, whole = end.value
        if not whole or not _MAGIC.match(raw, at):
            return at, whole, gives


def _members(raw: bytes, at: int, end: int):
    while at < end:
        at, whole = yield from _member(raw, at)
        if not whole:
            return


def _opened(raw: bytes):
    """(content, begin, end, first piece of a large one) of all compressed streams."""
    at = 0
    while m := _MAGIC.search(raw, at):
        at = m.start()
        end, whole, gives = _extent(raw, at)
        if gives:
            buffer, cut = bytearray(), False
            for out in _members(raw, at, end):
                buffer += out
                while len(buffer) > MAX_LAYER:
                    yield bytes(buffer[:MAX_LAYER]), at, end, not cut
                    del buffer[: MAX_LAYER // 2]
                    cut = True
            yield bytes(buffer), at, end, False
        at = end if whole else at + 1


def _wide(raw: bytes):
    for pattern, first, n in _WIDE if b"\0" in raw else ():
        for m in pattern.finditer(raw):
            yield m.group()[first::n].decode("ascii"), m.start(), m.end()


def _plain(raw: bytes) -> str:
    try:
        return raw.decode("utf-8")
    except UnicodeDecodeError:
        return raw.decode("latin-1")


def _inner(raw: bytes):
    """(text, begin, end, large) of the wide texts in the bytes and, in any depth,
    of what is compressed in them."""
    yield from ((*x, False) for x in _wide(raw))
    met, open_ = set(), [(_opened(raw), None)]  # some compressed files unpack to themselves
    while open_:
        streams, of = open_[-1]
        if (got := next(streams, None)) is None:
            open_.pop()
            continue
        content, *place, large = got
        place = of or place
        mark = (hashlib.sha256(content).digest(), *place)
        if mark not in met:
            met.add(mark)
            yield _plain(content), *place, large
            yield from ((t, *place, False) for t, _, _ in _wide(content))
            open_.append((_opened(content), place))
        elif large:
            yield "", *place, large


class Layer:
    """A text and, per character, the range of the original it stands for (None:
    the character itself; a number: the same range for all)."""

    __slots__ = ("text", "start", "end")

    def __init__(self, text: str, start: list[int] | int | None = None, end: list[int] | int | None = None):
        self.text, self.start, self.end = text, start, end

    def span(self, a: int, b: int) -> tuple[int, int]:
        if isinstance(self.start, int):
            return self.start, self.end
        return (a, b) if self.start is None else (min(self.start[a:b]), max(self.end[a:b]))

    def key(self) -> tuple:
        """The text and the places it stands for, which tell layers apart."""
        text = self.text if len(self.text) < _STEP else hashlib.sha256(self.text.encode("utf-8", "surrogatepass")).digest()
        if self.start is None or isinstance(self.start, int):
            return (text, self.start, self.end)
        return (text, hashlib.sha256(np.array([self.start, self.end], np.int64).tobytes()).digest())

    def rewritten(self, cuts: list[tuple[int, int, str]]) -> "Layer":
        """This layer with the ranges of ``cuts`` replaced by their texts."""
        text, s, e, at = [], [], [], 0
        one = isinstance(self.start, int)
        start, end = ((), ()) if one else (self.start or range(len(self.text)), self.end or range(1, len(self.text) + 1))
        for a, b, new in cuts:
            text += [self.text[at:a], new]
            if not one:
                x, y = self.span(a, b)
                s += [*start[at:a], *[x] * len(new)]
                e += [*end[at:a], *[y] * len(new)]
            at = b
        text = "".join([*text, self.text[at:]])
        return Layer(text, self.start, self.end) if one else Layer(text, [*s, *start[at:]], [*e, *end[at:]])


def _url(run: str) -> str | None:
    raw = bytes.fromhex(run.replace("%", ""))
    try:
        return raw.decode("utf-8")
    except UnicodeDecodeError:
        return raw.decode("latin-1")


def _escape(run: str) -> str | None:
    try:
        if run[:2] == "&#":
            return chr(int(run[3:-1], 16) if run[2] in "xX" else int(run[2:-1]))
        if run[:2] == "\\x":
            return _url(run.replace("\\x", "%"))
        if run[:2] == "\\U":
            return chr(int(run[2:], 16))
        units = b"".join(int(x, 16).to_bytes(2, "big") for x in run.split("\\u")[1:])
        return units.decode("utf-16-be", "replace")
    except (ValueError, OverflowError):
        return None


def _bytes_of(run: str) -> str | None:
    """The bytes of an escape, each as the character of its number."""
    if run[:1] == "%" or run[:2] == "\\x":
        return bytes.fromhex(run.replace("%", "").replace("\\x", "")).decode("latin-1")
    if run == "+":
        return " "
    return _SHORT[run[1:]] if run[1:] in _SHORT else _escape(run)


def unwrapped(layer: Layer):
    """The layers that one step of decoding finds in a layer, each with whether it
    is the first piece of large content."""
    text = layer.text
    for there, pattern, decode, exact in (("%" in text, _URL, _url, (_URL, _BYTE_URL)), ("\\" in text or "&#" in text, _ESCAPE, _escape, (_ESCAPE, _BYTE_ESCAPE))):
        cuts = [(m.start(), m.end(), new) for m in pattern.finditer(text) if (new := decode(m.group())) is not None] if there else []
        if not cuts:
            continue
        yield layer.rewritten(cuts), False
        tried = set()
        for each in exact:  # the same as bytes, which need not be text
            units = [(a, b, new) for a, b, run in ((m.start(), m.end(), m.group()) for m in each.finditer(text)) if (new := _bytes_of(run)) is not None]
            shown = layer.rewritten(units)
            raw = shown.text.encode("latin-1", "replace")
            if raw in tried or not (_MAGIC.search(raw) or b"\0" in raw):
                continue
            tried.add(raw)
            for inner, a, b, large in _inner(raw):
                yield Layer(inner, *shown.span(a, b)), large
    for m in _BASE64.finditer(text):
        run = m.group().rstrip("=")
        if run.isalpha() and (run.islower() or run.isupper() or run.istitle()):
            continue  # an ordinary word
        try:
            raw = base64.b64decode(run.replace("-", "+").replace("_", "/") + "=" * (-len(run) % 4))
        except (binascii.Error, ValueError):
            continue
        place = layer.span(m.start(), m.end())
        yield Layer(_plain(raw), *place), False
        for inner, _, _, large in _inner(raw):
            yield Layer(inner, *place), large


def scan(text: str) -> tuple[list[tuple[int, int, int]], list[tuple[int, int, int]], int, int]:
    """Base finds, all finds (start, end, kind), layers unwrapped, contents that
    were scanned in pieces."""
    base = finds(text)
    whole = Layer(text)
    every, seen, work, layers, oversized = set(base), {whole.key()}, [unwrapped(whole)], 0, 0
    while work:
        if (got := next(work[-1], None)) is None:
            work.pop()
            continue
        layer, large = got
        oversized += large
        if layer.text and (key := layer.key()) not in seen:
            seen.add(key)
            layers += 1
            every.update((*layer.span(a, b), kind) for a, b, kind in finds(layer.text))
            work.append(unwrapped(layer))
    order = lambda x: (x[0], x[2], x[1])
    return sorted(base, key=order), sorted(every, key=order), layers, oversized


def _joined(spans) -> str:
    return ",".join(f"{KINDS[k]}:{a}:{b}" for a, b, k in spans)


_FINDS = "doc_id long, base array<struct<start:int,end:int,kind:int>>, spans array<struct<start:int,end:int,kind:int>>, layers int, oversized int"
_SPAN = pa.list_(pa.struct([("start", pa.int32()), ("end", pa.int32()), ("kind", pa.int32())]))


def secrets(docs: DataFrame) -> DataFrame:
    """Per row: doc_id, base finds, all finds with their places in the text (code
    points, end exclusive), unwrapped layers and contents scanned in pieces."""
    schema = pa.schema([("doc_id", pa.int64()), ("base", _SPAN), ("spans", _SPAN), ("layers", pa.int32()), ("oversized", pa.int32())])
    row = lambda spans: [{"start": a, "end": b, "kind": k} for a, b, k in spans]

    def run(batches):
        for batch in C.chunks(batches):
            got = [scan(t) for t in batch.column("text").to_pylist()]
            yield C.batch_of(schema, batch.column("doc_id"), [row(x[0]) for x in got], [row(x[1]) for x in got], [x[2] for x in got], [x[3] for x in got])

    return C.id_text(docs).mapInArrow(run, _FINDS)


def masked(text: str, mark: str = "[SECRET]") -> str:
    """The text with every find replaced; finds that touch are replaced as one."""
    out, at = [], 0
    spans = sorted((a, b) for a, b, _ in scan(text)[1])
    while spans:
        a, b = spans.pop(0)
        while spans and spans[0][0] <= b:
            b = max(b, spans.pop(0)[1])
        out += [text[at:a], mark]
        at = b
    return "".join([*out, text[at:]])


def mask(docs: DataFrame, mark: str = "[SECRET]") -> DataFrame:
    """All rows and columns, secrets in the text masked; n_chars, if there is
    such a column, follows the text."""
    names = docs.columns
    C.bound_batches(docs.sparkSession)

    def run(batches):
        for batch in C.chunks(batches):
            old = batch.column("text").to_pylist()
            new = [t if t is None else masked(t, mark) for t in old]
            columns = {n: c for n, c in zip(batch.schema.names, batch.columns)}
            columns["text"] = pa.array(new, batch.schema.field("text").type)
            if "n_chars" in names:
                kept = columns["n_chars"].to_pylist()
                columns["n_chars"] = pa.array([n if a == b else len(b) for n, a, b in zip(kept, old, new)], batch.schema.field("n_chars").type)
            yield pa.RecordBatch.from_arrays([columns[n] for n in names], schema=batch.schema)

    return docs.mapInArrow(run, docs.schema)


def op6_secrets(spark, sf_dir) -> DataFrame:
    schema = pa.schema([("doc_id", pa.int64()), *((f"n_{k}", pa.int64()) for k in KINDS), ("base_sha256", pa.string()), ("spans", pa.string())])

    def digest(batches):
        for batch in batches:
            tuples = lambda name: [[(x["start"], x["end"], x["kind"]) for x in row] for row in batch.column(name).to_pylist()]
            base, every = tuples("base"), tuples("spans")
            count = [[sum(x[2] == k for x in row) for row in base] for k in range(3)]
            yield C.batch_of(schema, batch.column("doc_id"), *count, [hashlib.sha256(_joined(x).encode()).hexdigest() for x in base], [_joined(x) for x in every])

    return secrets(C.table(spark, sf_dir, "documents")).mapInArrow(digest, "doc_id long, n_assign long, n_access long, n_hex long, base_sha256 string, spans string")
