"""Secret scans that unwrap nested encodings until nothing new appears."""

from __future__ import annotations

import base64
import codecs
import hashlib
import re
import zlib
from bisect import bisect_left
from collections import deque
from collections.abc import Callable, Iterator
from functools import partial
from typing import NamedTuple

import pandas as pd
from pyspark.sql import DataFrame
from pyspark.sql import functions as F

KINDS = ("assign", "access", "hex")
#: Least lengths: the value of an assignment, a whole access key, a whole run of hexadecimal digits.
LEAST = {"assign": 12, "access": 18, "hex": 16}
#: Bytes up to which an unpacked layer is held at once, and the size of the pieces in which it is unpacked; a larger one is scanned in windows.
LAYER_BYTES, PIECE = 64 << 20, 1 << 20

_ASSIGN = re.compile(r"""(password|passwd|secret|token|api_?key)["']?\x20*[:=]\x20*["']?([A-Za-z0-9+/_.=-]+)""", re.IGNORECASE | re.ASCII)
_WORDS = ("password", "passwd", "secret", "token", "apikey", "api_key")
_ACCESS = re.compile(r"AKIA[A-Z0-9]+")
_HEX = re.compile(rf"[0-9a-f]{{{LEAST['hex']},}}")
_PERCENT = re.compile(r"(?:%[0-9A-Fa-f]{2})+")
_ESCAPE = re.compile(r"(?:\\u[0-9a-fA-F]{4})+|\\u\{[0-9a-fA-F]{1,6}\}|\\U[0-9a-fA-F]{8}|(?:\\x[0-9a-fA-F]{2})+|&#[0-9]{1,7};|&#[xX][0-9a-fA-F]{1,6};")
_BASE64 = re.compile(r"[A-Za-z0-9+/_-]{16,}={0,2}")
_WRAPPED = re.compile(r"(?<![A-Za-z0-9+/])[A-Za-z0-9+/]{16,}+(?:\r?\n[A-Za-z0-9+/]{2,}+)+={0,2}")
#: Whole sequences of UTF-8, and what makes an escape of each sign that begins one.
_UTF8 = re.compile(rb"(?:[\x00-\x7f]|[\xc2-\xdf][\x80-\xbf]|\xe0[\xa0-\xbf][\x80-\xbf]|[\xe1-\xec\xee\xef][\x80-\xbf]{2}|\xed[\x80-\x9f][\x80-\xbf]|\xf0[\x90-\xbf][\x80-\xbf]{2}|[\xf1-\xf3][\x80-\xbf]{3}|\xf4[\x80-\x8f][\x80-\xbf]{2})+")
_BODIES = {"%": re.compile(r"[0-9A-Fa-f]{2}"), "\\": re.compile(r"u[0-9a-fA-F]{4}|u\{[0-9a-fA-F]{1,6}\}|U[0-9a-fA-F]{8}|x[0-9a-fA-F]{2}"), "&": re.compile(r"#[0-9]{1,7};|#[xX][0-9a-fA-F]{1,6};")}
#: Escapes of escapes in a row from which they are undone at once, but for the last.
CHAIN = 16
#: Ends of windows: a blank or line end between two pieces without escapes that no match, plain or after decoding, reaches across.
_CUT = re.compile(r"(?<!\S)[^\s%\\&]*(?:[^\s%\\&:=](\x20)[^\s%\\&:=]|[^\s%\\&A-Za-z0-9+/](\n)[^\s%\\&])[^\s%\\&]*(?=\s)")


class Span(NamedTuple):
    kind: str
    start: int
    end: int


class Layer(NamedTuple):
    """A text and, for each of its code points, the start and the end of what it came from in the document.

    ``starts`` is None for the document itself; ``whole`` is set instead for a layer that came from one
    encoded piece and whose parts have no place of their own. ``decoded`` lists the runs that differ from the
    layer before, so that only what touches one of them is new.
    """

    text: str
    starts: list[int] | None = None
    ends: list[int] | None = None
    whole: tuple[int, int] | None = None
    decoded: list[tuple[int, int]] | None = None

    def place(self, start: int, end: int) -> tuple[int, int]:
        if self.whole:
            return self.whole
        return (start, end) if self.starts is None else (self.starts[start], self.ends[end - 1])

    def new(self, start: int, end: int) -> bool:
        if self.decoded is None:
            return True
        k = bisect_left(self.decoded, (start, start))
        return (k > 0 and self.decoded[k - 1][1] > start) or (k < len(self.decoded) and self.decoded[k][0] < end)


def base_spans(text: str) -> list[Span]:
    """The plain matches of each kind, leftmost and without overlap, without those that are too short."""
    found: list[Span] = []
    low = text.lower()
    if any(w in low for w in _WORDS):
        found += [Span("assign", m.start(), m.end()) for m in _ASSIGN.finditer(text) if len(m[2]) >= LEAST["assign"]]
    found += [Span("access", m.start(), m.end()) for m in _ACCESS.finditer(text) if m.end() - m.start() >= LEAST["access"]]
    found += [Span("hex", m.start(), m.end()) for m in _HEX.finditer(text)]
    return found


Piece = tuple[int, int, str]


def _percent(run: str) -> list[Piece]:
    """The parts of a run of percent escapes that are whole UTF-8, decoded; other bytes stay as they stand."""
    raw = bytes.fromhex(run.replace("%", ""))
    return [(3 * m.start(), 3 * m.end(), m[0].decode()) for m in _UTF8.finditer(raw)]


def _escaped(run: str) -> str:
    if run.startswith("&#"):
        digits = run[2:-1]
        return chr(int(digits[1:], 16) if digits[0] in "xX" else int(digits))
    if run.startswith("\\u{"):
        return chr(int(run[3:-1], 16))
    if run.startswith("\\U"):
        return chr(int(run[2:], 16))
    if run.startswith("\\x"):
        raw = bytes.fromhex(run.replace("\\x", ""))
        try:
            return raw.decode("utf-8")
        except ValueError:
            return raw.decode("latin-1")
    return b"".join(bytes.fromhex(h) for h in run.split("\\u")[1:]).decode("utf-16-be", "replace")


def _escape(run: str) -> list[Piece]:
    try:
        return [(0, len(run), _escaped(run))]
    except (ValueError, OverflowError):
        return []


def _unchained(text: str, sign: str, at: int) -> tuple[str, int]:
    """The sign and the body's place of the last escape of a chain, which ``sign`` and ``at`` start and whose escapes each decode to the next one's sign; the same two if the chain is short."""
    links, now, place = 0, sign, at
    while pattern := _BODIES.get(now):
        m = pattern.match(text, place)
        got = m and (_percent("%" + m[0]) if now == "%" else _escape(now + m[0]))
        if not got or got[0][2] not in _BODIES or not _BODIES[got[0][2]].match(text, m.end()):
            break
        links, now, place = links + 1, got[0][2], m.end()
    return (now, place) if links >= CHAIN else (sign, at)


def _substituted(layer: Layer, pattern: re.Pattern, decode: Callable[[str], list[Piece]]) -> Layer | None:
    """The layer with every run of a text encoding decoded, keeping each code point's place; None if none decodes.

    Escapes of an escape's own sign could nest as deep as the text is long. Such a chain shows nothing
    new before its end, since no pattern has the signs that begin escapes, so it is cut short at once.
    """
    text = layer.text
    parts: list[str] = []
    starts: list[int] = []
    ends: list[int] = []
    runs: list[tuple[int, int]] = []
    at = size = 0

    def keep(upto: int) -> None:
        nonlocal size
        parts.append(text[at:upto])
        starts.extend(range(at, upto) if layer.starts is None else layer.starts[at:upto])
        ends.extend(range(at + 1, upto + 1) if layer.ends is None else layer.ends[at:upto])
        size += upto - at

    def put(a: int, b: int, got: str) -> None:
        nonlocal size, at
        share = (b - a) / len(got)
        even = share == int(share) and share > 0
        for k in range(len(got)):
            x, y = (a + int(k * share), a + int((k + 1) * share)) if even else (a, b)
            starts.append(x if layer.starts is None else layer.starts[x])
            ends.append(y if layer.ends is None else layer.ends[y - 1])
        parts.append(got)
        size += len(got)
        at = b

    for m in pattern.finditer(text):
        if m.end() <= at:
            continue
        for a, b, got in decode(m[0]):
            a, b = m.start() + a, m.start() + b
            if a < at or not got or got == text[a:b]:
                continue
            keep(a)
            before = size
            put(a, b, got)
            if got[-1] in _BODIES:
                sign, at = _unchained(text, got[-1], b)
                parts[-1] = got[:-1] + sign
                ends[-1] = at if layer.ends is None else layer.ends[at - 1]
            runs.append((before, size))
    if not runs:
        return None
    keep(len(text))
    out = "".join(parts)
    return Layer(out, whole=layer.whole, decoded=runs) if layer.whole else Layer(out, starts, ends, decoded=runs)


Source = Callable[[], Iterator[bytes]]


def _mode(head: bytes) -> int | None:
    """How zlib is to read what begins so: 31 for gzip, 15 for zlib."""
    if head[:2] == b"\x1f\x8b":
        return 31
    return 15 if len(head) > 2 and head[0] & 15 == 8 and int.from_bytes(head[:2], "big") % 31 == 0 else None


def _inflated(pieces: Iterator[bytes]) -> Iterator[tuple[bytes, int]]:
    """What the members of a compressed stream hold, in pieces; with a member's last piece, the place after it, else 0.

    Ends at what is no member, is broken or is cut off. Zero bytes may stand between members.
    """
    at, left, worker, first = 0, b"", None, True
    while True:
        if worker is None:
            while True:
                if not first:
                    at, left = at + len(left) - len(left.lstrip(b"\0")), left.lstrip(b"\0")
                if len(left) > 2 or (more := next(pieces, None)) is None:
                    break
                left += more
            if (mode := _mode(left)) is None:
                return
            worker, first = zlib.decompressobj(mode), False
        try:
            out = worker.decompress(left, PIECE)
        except zlib.error:
            return
        rest = worker.unused_data if worker.eof else worker.unconsumed_tail
        at, left = at + len(left) - len(rest), rest
        yield out, at if worker.eof else 0
        if worker.eof:
            worker = None
        elif not left and len(out) < PIECE:
            if (more := next(pieces, None)) is None:
                return
            left = more


def _content(source: Source, end: int) -> Iterator[bytes]:
    for out, at in _inflated(source()):
        yield out
        if at == end:
            return


def _after(source: Source, end: int) -> Iterator[bytes]:
    for piece in source():
        if end < len(piece):
            yield piece[end:]
        end = max(0, end - len(piece))


def _held(data: bytes) -> Source:
    return lambda: iter((data,))


def _sources(raw: bytes) -> Iterator[Source]:
    """What is left of ``raw`` when all compressed members in it are unpacked; what follows the members is taken too."""
    todo, met = [_held(raw)], set()
    while todo:
        source = todo.pop()
        if _mode(next(source(), b"")) is None:
            yield source
            continue
        mark = hashlib.sha256()
        for piece in source():
            mark.update(piece)
        if mark.digest() in met:
            continue
        met.add(mark.digest())
        size = end = grown = 0
        for out, at in _inflated(source()):
            grown += len(out)
            if at:
                size, end = grown, at
        if not end:
            yield source
            continue
        inner, rest = partial(_content, source, end), partial(_after, source, end)
        todo.append(_held(b"".join(inner())) if size <= LAYER_BYTES else inner)
        if next(rest(), b""):
            todo.append(rest)


def _texts(source: Source) -> Iterator[str]:
    """A source's text, at once or in windows if it is large; bytes that aren't UTF-8 count as one odd sign each."""
    held: list[bytes] = []
    size = 0
    for piece in source():
        size += len(piece)
        if size > LAYER_BYTES:
            return _windows(source)
        held.append(piece)
    return iter((b"".join(held).decode("utf-8", "replace"),))


def _ended(pieces: Iterator[bytes]) -> Iterator[bytes]:
    """The pieces that aren't empty, then an empty one."""
    yield from filter(None, pieces)
    yield b""


def _windows(source: Source) -> Iterator[str]:
    """A large text in windows of about ``LAYER_BYTES``, longer where it has no place for a cut."""
    decoder = codecs.getincrementaldecoder("utf-8")("replace")
    parts: list[str] = []
    size = 0
    for piece in _ended(source()):
        parts.append(decoder.decode(piece, final=not piece))
        size += len(parts[-1])
        if size < LAYER_BYTES:
            continue
        # cuts are sought in the last pieces; the lead is kept so that the first token of the tail is whole
        tail = "".join(parts[-2:])
        cut = max((m.end(m.lastindex) for m in _CUT.finditer(tail) if m.start()), default=0)
        if cut:
            yield "".join(parts[:-2]) + tail[:cut]
            parts = [tail[cut:]]
            size = len(parts[0])
    yield "".join(parts)


def _unwrapped(run: str) -> Iterator[Iterator[str]]:
    """The texts in a run of base64 digits, through any compressed layers; a digit too many at the end is left out."""
    bare = re.sub(r"[\r\n=]", "", run).translate({45: "+", 95: "/"})
    bare = bare[: len(bare) - (len(bare) % 4 == 1)]
    for source in _sources(base64.b64decode(bare + "=" * (-len(bare) % 4))):
        yield _texts(source)


def _children(layer: Layer) -> Iterator[Iterator[Layer]]:
    """The layers that a layer holds; each comes as the windows in which it is read, mostly one."""
    text = layer.text
    if "%" in text and (got := _substituted(layer, _PERCENT, _percent)):
        yield iter((got,))
    if ("\\" in text or "&#" in text) and (got := _substituted(layer, _ESCAPE, _escape)):
        yield iter((got,))
    for pattern in (_BASE64, _WRAPPED):
        for m in pattern.finditer(text):
            if layer.new(*m.span()):
                for inner in _unwrapped(m[0]):
                    yield (Layer(x, whole=layer.place(*m.span())) for x in inner)


def secret_spans(text: str | None) -> tuple[list[Span], list[Span]]:
    """The plain spans and all spans of a text, in order of start, then kind as listed, then end.

    A worklist of layers starts with the text. Each layer is scanned with the plain patterns; then its
    URL escapes, its Unicode escapes and each of its base64 pieces (unpacked if compressed, all members)
    make further layers; those too large to be held are read window by window. A layer whose text and place were met before is not taken again, so that cycles end and the
    list runs dry. What a decoded layer shows is reported at the place in the document where it came
    from. A null text counts as empty.
    """
    order = lambda s: (s.start, KINDS.index(s.kind), s.end)
    text = text or ""
    plain = base_spans(text)
    every = set(plain)
    met = {(hash(text), len(text), None)}

    def walk(first: Layer) -> None:
        queue = deque([first])
        while queue:
            layer = queue.popleft()
            if layer.starts is not None or layer.whole:
                every.update(Span(s.kind, *layer.place(s.start, s.end)) for s in base_spans(layer.text) if layer.new(s.start, s.end))
            for windows in _children(layer):
                ahead = next(windows)
                while (child := ahead) is not None:
                    ahead = next(windows, None)
                    mark = hash(child.text), len(child.text), child.whole
                    if mark not in met:
                        met.add(mark)
                        # all windows but the last are settled at once, so that one is held at a time
                        queue.append(child) if ahead is None else walk(child)

    walk(Layer(text))
    return sorted(plain, key=order), sorted(every, key=order)


def joined(spans: list[Span]) -> str:
    return ",".join(f"{s.kind}:{s.start}:{s.end}" for s in spans)


def scanned(docs: DataFrame, text_col: str = "text") -> DataFrame:
    """``docs`` without its text, with the counts ``n_assign``, ``n_access``, ``n_hex`` of plain spans, ``base_spans`` and ``spans`` last.

    Whole texts are scanned, one row in, one row out. Columns of these names in ``docs`` are replaced;
    others pass through.
    """
    names = [*(f"n_{k}" for k in KINDS), "base_spans", "spans"]
    kept = [c for c in docs.columns if c not in (text_col, *names)]

    def run(batches: Iterator[pd.DataFrame]) -> Iterator[pd.DataFrame]:
        for batch in batches:
            found = [secret_spans(t) for t in batch.pop(text_col)]
            for kind in KINDS:
                batch[f"n_{kind}"] = [sum(s.kind == kind for s in plain) for plain, _ in found]
                batch[f"n_{kind}"] = batch[f"n_{kind}"].astype("int64")
            batch["base_spans"] = [joined(plain) for plain, _ in found]
            batch["spans"] = [joined(every) for _, every in found]
            yield batch

    columns = [F.lit(0).cast("long").alias(n) if n.startswith("n_") else F.lit("").alias(n) for n in names]
    return docs.select(*kept, text_col).mapInPandas(run, docs.select(*kept, *columns).schema)
