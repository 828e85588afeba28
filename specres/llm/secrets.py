"""Secret scan with a recursive decoding worklist.

Three kinds of secrets are matched in the text itself (the base spans). The whole text with its percent
escapes decoded is a layer, so is the whole text with its Unicode escapes decoded (a secret may be escaped in
part), and so is each run of base64 and gzip or zlib data inside base64. A layer is scanned in the same way
and may hold further layers. Bytes that are no text spoil nothing around them: a byte is one code point of a layer,
and so is a pair of surrogate escapes. A worklist runs until no layer is
left; a layer whose content was seen in this text at the same place is not entered again, which ends
cycles. A match in a layer is mapped back, offset by offset, to the code points of the original text
that encode it.

Defined results: a null text counts as empty; an empty text has no spans and the digest of the empty
string; repeated rows give repeated results; an empty table gives no rows; other columns are ignored.
Compressed data is inflated wherever a header stands in a layer: every member, streams within streams, and of a
damaged stream what comes before the damage. Output of more than ``PIECE`` bytes is scanned in pieces that overlap by
``OVERLAP``, as all of it stands at one place in the text and only whether there is a secret matters; a stream
that goes on behind its piece is opened again. A secret whose encoded form in such output is longer than ``OVERLAP`` can be missed.
"""

from __future__ import annotations

import base64
import functools
import hashlib
import itertools
import re
import zlib
from collections.abc import Callable, Iterator
from typing import NamedTuple

import numpy as np
import pyarrow as pa
from pyspark.sql import DataFrame

from specres.llm.common import id_and_text, in_arrow

KINDS = ("assign", "access", "hex")
#: Inflated data is scanned in pieces of so many bytes; they overlap by so many, within which a secret with its encodings must lie.
PIECE, OVERLAP = 4 << 20, 1 << 20
_STEP = 1 << 16

# fixed values: the three patterns
ASSIGN = re.compile(r"""(password|passwd|secret|token|api_?key)["']?\x20*[:=]\x20*["']?([A-Za-z0-9+/_.=-]+)""", re.I | re.A)
ACCESS = re.compile(r"AKIA[A-Z0-9]+")
HEX = re.compile(r"[0-9a-f]{24,}")

_PERCENT = re.compile(r"%([0-9A-Fa-f]{2})")
_ESCAPE = re.compile(r"\\+(?:u([Dd][89ABab][0-9A-Fa-f]{2})\\+u([Dd][C-Fc-f][0-9A-Fa-f]{2})|u([0-9A-Fa-f]{4})|x([0-9A-Fa-f]{2}))")
# base64, also wrapped: a run goes on behind a line break, written out or as the escape \n
_B, _WRAP = r"[A-Za-z0-9+/_-]", r"(?:[\x20\t]*(?:\r\n?|\n)[\x20\t]*|(?:\\r)?\\n)"
_BASE64 = re.compile(rf"(?<!{_B})(?:{_B}{{16,}}+|{_B}++(?={_WRAP}{_B}))(?:{_WRAP}{_B}++)*={{0,2}}")
# gzip, and the two bytes of every zlib header without a preset dictionary
_HEADER = re.compile(b"|".join([re.escape(b"\x1f\x8b\x08"), *(re.escape(bytes((a, b))) for a in range(0x08, 0x80, 0x10) for b in range(256) if not (a << 8 | b) % 31 and not b & 0x20)]), re.S)
_LINE = re.compile(rf"{_B}{{16,}}={{0,2}}")
_CELL = re.compile(r"[A-Za-z0-9+/_=-]++")
#: The shortest secret, and its base64.
_SHORTEST, _LEAST = 12, 16
_WORDS = ("password", "passwd", "secret", "token", "apikey", "api_key")


def matches(text: str) -> list[tuple[str, int, int]]:
    """(kind, start, end) of the three kinds, each leftmost and without overlaps; short ones are dropped."""
    found = []
    low = text.lower()
    if any(w in low for w in _WORDS):
        found += [("assign", m.start(), m.end()) for m in ASSIGN.finditer(text) if m.end(2) - m.start(2) >= 6]
    if "AKIA" in text:
        found += [("access", m.start(), m.end()) for m in ACCESS.finditer(text) if m.end() - m.start() >= 20]
    found += [("hex", m.start(), m.end()) for m in HEX.finditer(text)]
    return found


def _escaped(m: re.Match) -> str:
    """The code point of a Unicode escape; half of a surrogate pair by itself is a replacement character."""
    if m[1]:
        return chr(0x10000 + ((int(m[1], 16) & 0x3FF) << 10) + (int(m[2], 16) & 0x3FF))
    code = int(m[3] or m[4], 16)
    return "\ufffd" if 0xD800 <= code <= 0xDFFF else chr(code)


Rest = Callable[[], Iterator[bytes]] | None


class Layer(NamedTuple):
    """A decoded text: code point i stands for ``starts[i]`` to ``ends[i]`` of the text around it. Both never fall."""

    text: str
    starts: np.ndarray
    ends: np.ndarray
    rest: Rest = None  # of a piece of a long stream: what opens the stream behind the piece

    def place(self, start: int, end: int) -> tuple[int, int]:
        return int(self.starts[start]), int(self.ends[end - 1])

    def inner(self, other: Layer) -> Layer:
        """A layer of this layer, with its places in the text around this one."""
        if not any(self.starts.strides) or not any(other.starts.strides):  # all at one place
            start, end = self.place(int(other.starts[0]), int(other.ends[0]))
            return Layer(other.text, *(np.broadcast_to(x, len(other.text)) for x in (start, end)), other.rest)
        return Layer(other.text, self.starts[other.starts], self.ends[other.ends - 1], other.rest)


def _whole(text: str, escape: re.Pattern, value: Callable[[re.Match], str]) -> Layer | None:
    """The whole ``text`` with each escape as one code point, so that what stands beside an escape stays beside it."""
    parts, at, first = [], 0, np.ones(len(text), bool)
    for m in escape.finditer(text):
        parts += (text[at : m.start()], value(m))
        first[m.start() + 1 : m.end()] = False
        at = m.end()
    if not at:
        return None
    starts = np.flatnonzero(first)
    return Layer("".join([*parts, text[at:]]), starts, np.append(starts[1:], len(text)))


def _inflated(source: Iterator[bytes], state: dict[str, int]) -> Iterator[bytes]:
    """What the gzip member or zlib stream at the head of ``source`` inflates to, up to its end or damage.
    ``state`` gets the number of bytes it takes and whether it ended."""
    d, fed = zlib.decompressobj(47), 0
    state |= {"used": 0, "ended": 0}
    for data in source:
        fed += len(data)
        full = False
        while (data or full) and not d.eof:
            before = d.copy()
            try:
                out = d.decompress(data, _STEP)
            except zlib.error:  # what came out before, byte by byte
                state["used"] = fed - len(data)
                for i in range(len(data)):
                    try:
                        out = before.decompress(data[i : i + 1])
                    except zlib.error:
                        return
                    state["used"] += 1
                    if out:
                        yield out
                return
            data, full = d.unconsumed_tail, len(out) == _STEP
            state |= {"used": fed - len(data) - len(d.unused_data), "ended": int(d.eof)}
            if out:
                yield out
        if d.eof:
            return


def _behind(open_: Callable[[], Iterator[bytes]], skip: int) -> Iterator[bytes]:
    for data in open_():
        if skip < len(data):
            yield data[skip:]
        skip = max(0, skip - len(data))


def _pieces(open_: Callable[[], Iterator[bytes]]) -> Iterator[tuple[bytes, Rest]]:
    """A stream in overlapping pieces, each with what opens the stream behind it (None with the last)."""
    held, end = bytearray(), 0
    for data in open_():
        if len(held) >= PIECE:
            yield bytes(held), functools.partial(_behind, open_, end)
            del held[: len(held) - OVERLAP]
        held += data
        end += len(data)
    yield bytes(held), None


def _streams(layer: Layer) -> Iterator[Layer]:
    """The compressed streams that stand in a decoded layer."""
    raw, at = layer.text.encode("latin-1", "replace"), 0
    while m := _HEADER.search(raw, at):
        at = m.start()
        if layer.rest and at > 0 and at >= len(raw) - OVERLAP:
            return  # the next piece has it
        state: dict[str, int] = {}

        def open_(start=at, state=state):
            here = (raw[i : i + _STEP] for i in range(start, len(raw), _STEP))
            return _inflated(itertools.chain(here, layer.rest() if layer.rest else ()), state)

        if sum(map(len, open_())) >= _SHORTEST:
            place = at, max(at + 1, min(at + state["used"], len(raw)))
            for piece, rest in _pieces(open_):
                yield Layer(piece.decode("latin-1"), *(np.broadcast_to(x, len(piece)) for x in place), rest)
            at = at + state["used"] if state["ended"] else at + 1
        else:
            at += 1


def layers(text: str) -> Iterator[Layer]:
    """What ``text`` decodes to: all its escapes of one sort, or one run. A byte is the code point of its value:
    the three patterns and all encodings are ASCII, so no more of the bytes' own encoding is needed."""
    if "%" in text and (got := _whole(text, _PERCENT, lambda m: chr(int(m[1], 16)))):
        yield got
    if ("\\u" in text or "\\x" in text) and (got := _whole(text, _ESCAPE, _escaped)):
        yield got
    for m in _BASE64.finditer(text):
        lines = [x.span() for x in _CELL.finditer(text, *m.span())]
        if len(lines) > 1:
            # behind the escape of a line break its letter is no part of the data
            lines = [(a + (a > m.start() and text[a - 1] == "\\"), b) for a, b in lines]
            for line in _LINE.finditer(text, *m.span()):
                yield from _unpacked(line[0], np.arange(*line.span()))
            lines = [x for x in lines if x[0] < x[1]]
        yield from _unpacked("".join(text[a:b] for a, b in lines), np.concatenate([np.arange(a, b) for a, b in lines]))


def _unpacked(run: str, cells: np.ndarray) -> Iterator[Layer]:
    """What base64 holds whose characters stand at ``cells``. Its beginning may be glued to other characters, so that
    it is decoded from each of the first four; what is out of phase or no base64 is rubbish beside what is."""
    body = run.rstrip("=").replace("-", "+").replace("_", "/")
    for phase in range(4):
        part = body[phase:]
        part = part[: len(part) - (len(part) % 4 == 1)]
        if len(part) < _LEAST:
            break
        raw = base64.b64decode(part + "=" * (-len(part) % 4))
        quads = phase + 4 * (np.arange(len(raw)) // 3)
        yield Layer(raw.decode("latin-1"), cells[quads], cells[np.minimum(quads + 3, len(cells) - 1)] + 1)


def scan(text: str) -> tuple[list[tuple[str, int, int]], list[tuple[str, int, int]]]:
    """The base spans, and all spans: those of every decoded layer are added at their place in ``text``."""
    base = matches(text)
    found = set(base)
    seen: set[bytes] = set()
    todo = [layers(text)]  # depth first, so that one piece of a long stream is held at a time
    while todo:
        layer = next(todo[-1], None)
        if layer is None:
            todo.pop()
            continue
        key = hashlib.blake2b(layer.text.encode(), digest_size=16)
        if any(layer.starts.strides):
            key.update(layer.starts.tobytes() + layer.ends.tobytes())
        else:
            key.update(b"%d %d" % layer.place(0, 1))
        key.update(b"rest" if layer.rest else b"")
        if key.digest() in seen:
            continue
        seen.add(key.digest())
        for kind, start, end in matches(layer.text):
            found.add((kind, *layer.place(start, end)))
        todo.append(layer.inner(x) for layer in (layer,) for x in itertools.chain(layers(layer.text), _streams(layer)))
    return base, sorted(found, key=lambda x: (x[1], KINDS.index(x[0]), x[2]))


def _listed(spans: list[tuple[str, int, int]]) -> str:
    return ",".join(f"{k}:{s}:{e}" for k, s, e in spans)


def _scanned():
    def one(batch: pa.RecordBatch) -> pa.RecordBatch:
        counts: list[list[int]] = [[], [], []]
        digests, listed = [], []
        for text in batch.column("text").to_pylist():
            base, every = scan(text)
            base.sort(key=lambda x: (x[1], KINDS.index(x[0])))
            for kind, col in zip(KINDS, counts, strict=True):
                col.append(sum(k == kind for k, _, _ in base))
            digests.append(hashlib.sha256(_listed(base).encode()).hexdigest())
            listed.append(_listed(every))
        return pa.RecordBatch.from_arrays([batch.column("doc_id"), *[pa.array(c, pa.int64()) for c in counts], pa.array(digests, pa.string()), pa.array(listed, pa.string())], names=["doc_id", "n_assign", "n_access", "n_hex", "base_sha256", "spans"])

    return one


def scan_secrets(docs: DataFrame, id_col: str = "doc_id", text_col: str = "text") -> DataFrame:
    """``doc_id, n_assign, n_access, n_hex, base_sha256, spans`` of every whole text. No shuffle."""
    return in_arrow(id_and_text(docs, id_col, text_col), _scanned, "doc_id long, n_assign long, n_access long, n_hex long, base_sha256 string, spans string")
