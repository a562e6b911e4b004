"""Secret scan with a recursive decoding worklist.

The raw text is the first layer. Each layer is scanned, then every encoded stretch of it (percent
escapes, Unicode escapes, UTF-16, base64 at each of its four phases and over line breaks, and compressed
bytes in decoded layers) is decoded into a layer of its own that remembers, for each character, the
stretch of the original text it came from. Bytes become the characters of the same number, so no
layer is refused: patterns and encodings are ASCII and find the readable stretches between others.
Layers are taken from a worklist until none is left; a layer seen before at the same place is not
taken again, so cycles end. Matches in inner layers are reported at their place in the original
text. Compressed content is scanned while it is inflated, whatever its size, and as far as it goes.
"""

from __future__ import annotations

import binascii
import hashlib
import re
import zlib
from urllib.parse import unquote_to_bytes

import numpy as np
import pyarrow as pa
from pyspark.sql import DataFrame, SparkSession, functions as F

from netdist.llm.common import table

# Kinds in their listed order.
KINDS = ("assign", "access", "hex")
#: Compressed bytes fed, and inflated bytes scanned, at once; consecutive scans share OVERLAP bytes.
FEED, PIECE, OVERLAP = 1 << 16, 4_000_000, 1 << 16

_ASSIGN = re.compile(r"(?ia:password|passwd|secret|token|api_?key)[\"']? *[:=] *[\"']?([A-Za-z0-9+/_.=-]+)")
_WORDS = ("passw", "secret", "token", "api")
_ACCESS = re.compile(r"AKIA[A-Z0-9]{14,}")
_HEX = re.compile(r"[0-9a-f]{16,}")
_PERCENT = re.compile(r"%[0-9A-Fa-f]{2}")
_PERCENTS = re.compile(r"(?:%[0-9A-Fa-f]{2})+")
_ESCAPE = re.compile(r"\\u\{([0-9A-Fa-f]{1,6})\}|\\u([0-9A-Fa-f]{4})|\\U([0-9A-Fa-f]{8})|\\x([0-9A-Fa-f]{2})|%u([0-9A-Fa-f]{4})|&#[xX]0*([0-9A-Fa-f]{1,6});|&#0*(?P<decimal>[0-9]{1,7});")
#: Plain characters in two bytes each, either byte first.
_WIDE = re.compile(r"(?:[\t\n\r -~]\0){4,}|(?:\0[\t\n\r -~]){4,}")
_BASE64 = re.compile(r"[A-Za-z0-9+/_-]{16,}+={0,2}")
_BREAK = r"[ \t]*+(?:\r?\n|\r|(?:\\r)?\\n)[ \t>]*+"
_WRAPPED = re.compile(rf"(?<![A-Za-z0-9+/_-])[A-Za-z0-9+/_-]++(?:{_BREAK}[A-Za-z0-9+/_-]++)++={{0,2}}")
_RUN = re.compile(rf"{_BREAK}|[A-Za-z0-9+/_=-]++")
#: First bytes of gzip and of zlib without a preset dictionary.
_PACKED = re.compile(b"\x1f\x8b\x08|" + b"|".join(re.escape(bytes([c, f])) for c in range(8, 128, 16) for f in range(256) if not (c * 256 + f) % 31 and not f & 32))


def base_spans(text: str) -> list[tuple[int, int, int]]:
    """(start, kind index, end) of the base patterns, sorted."""
    out = []
    low = text.lower()
    if any(w in low for w in _WORDS):
        out = [(m.start(), 0, m.end()) for m in _ASSIGN.finditer(text) if m.end(1) - m.start(1) >= 12]
    if "AKIA" in text:
        out += [(m.start(), 1, m.end()) for m in _ACCESS.finditer(text)]
    out += [(m.start(), 2, m.end()) for m in _HEX.finditer(text)]
    return sorted(out)


class Layer:
    """A decoded text and, for each character, the start and end of its source in the original."""

    def __init__(self, text: str, starts, ends):
        self.text, self.starts, self.ends = text, starts, ends


def _inflated(raw: bytes, at: int):
    """(content, end of the bytes read, whether the stream ended) by pieces, of the zlib or gzip stream at ``at``.

    A cut or damaged stream gives what comes before the cut (False) or the damage (None).
    """
    d, last = zlib.decompressobj(47), at
    for last in range(at, len(raw), FEED):
        data = raw[last : last + FEED]
        while data and not d.eof:
            before = d.copy()
            try:
                out, data = d.decompress(data, PIECE), d.unconsumed_tail
            except zlib.error:
                good = []
                try:  # byte by byte up to the damage
                    for k in range(len(data)):
                        good.append(before.decompress(data[k : k + 1]))
                except zlib.error:
                    pass
                yield b"".join(good), min(last + FEED, len(raw)) - len(data) + len(good) + 1, None
                return
            if out and not d.eof:
                yield out, None, False
            elif d.eof:
                yield out, min(last + FEED, len(raw)) - len(d.unused_data), True
        if d.eof:
            return
    yield d.flush(), len(raw), False


def _kinds_inflated(raw: bytes, at: int, known: dict) -> tuple[set[int], int, bool | None]:
    """Kinds of secrets in the stream at ``at``, and the last end and state that _inflated gives."""
    kinds, window, enough, end, done = set(), b"", PIECE, at + 1, None
    for piece, end, done in _inflated(raw, at):
        window += piece
        if len(window) >= enough:
            spans, begun = _decoded(window.decode("latin-1"), known)
            kinds |= {k for _, k, _ in spans}
            # kept: the overlap, blanks that a match may reach over, and compressed stretches that go on
            cut = len(window[: max(0, len(window) - OVERLAP)].rstrip(b" :='\"")) - OVERLAP
            window = window[max(0, min(begun, cut)) :]
            enough = 2 * len(window) + PIECE
    if window:
        kinds |= {k for _, k, _ in _decoded(window.decode("latin-1"), known)[0]}
    return kinds, end, done


def _escapes(layer: Layer, pattern: re.Pattern, value, width: int = 0) -> Layer | None:
    """The layer with every match of pattern replaced by value(match); None if it has none.

    width: characters that each new one stands for; 0 where all of them stand for the whole match.
    """
    text, starts, ends, end = [], [], [], 0
    for m in pattern.finditer(layer.text):
        new = value(m)
        if new is None:
            continue
        a, b = m.span()
        text += [layer.text[end:a], new]
        starts += [layer.starts[end:a], layer.starts[a:b:width] if width else np.full(len(new), layer.starts[a])]
        ends += [layer.ends[end:a], layer.ends[a + width - 1 : b : width] if width else np.full(len(new), layer.ends[b - 1])]
        end = b
    return Layer("".join([*text, layer.text[end:]]), np.concatenate([*starts, layer.starts[end:]]), np.concatenate([*ends, layer.ends[end:]])) if end else None


def _from_percents(m: re.Match) -> str:
    return unquote_to_bytes(m.group()).decode("latin-1")


def _from_escape(m: re.Match) -> str | None:
    code = int(m["decimal"]) if m["decimal"] else int(m[m.lastindex], 16)
    return chr(code) if code < 0x110000 and not 0xD800 <= code < 0xE000 else None


def _runs(text: str):
    """(characters, their indices in text) of base64 runs, and of runs joined over line breaks."""
    for m in _BASE64.finditer(text):
        yield m.group(), np.arange(m.start(), m.end())
    for m in _WRAPPED.finditer(text) if "\n" in text or "\r" in text or "\\n" in text else ():
        lines = [r for r in _RUN.finditer(text, m.start(), m.end()) if r.group()[0] not in " \t\r\n\\"]
        if sum(r.end() - r.start() for r in lines) >= 16:
            yield "".join(r.group() for r in lines), np.concatenate([np.arange(r.start(), r.end()) for r in lines])


def _from_wide(m: re.Match) -> str:
    return m.group().replace("\0", "")


def _encoded(text: str) -> bool:
    """Whether a text holds escapes or UTF-16."""
    return bool(_PERCENT.search(text) or ("\\" in text or "%u" in text or "&#" in text) and _ESCAPE.search(text) or "\0" in text and _WIDE.search(text))


def _telling(text: str) -> bool:
    """Whether a decoded text holds anything to report or to decode."""
    return bool(base_spans(text) or _encoded(text) or _PACKED.search(text.encode("latin-1")) or next(_runs(text), None))


def _from_base64(layer: Layer):
    for run, at in _runs(layer.text):
        run = run.rstrip("=").replace("-", "+").replace("_", "/")
        for phase in range(4):
            body = run[phase : len(run) - ((len(run) - phase) % 4 == 1)]
            text = binascii.a2b_base64(body + "=" * (-len(body) % 4)).decode("latin-1")
            if _telling(text):  # three bytes come from four characters
                first = phase + np.arange(len(text)) // 3 * 4
                yield Layer(text, layer.starts[at[first]], layer.ends[at[np.minimum(first + 3, len(at) - 1)]])


def _decoded(text: str, known: dict) -> tuple[set[tuple[int, int, int]], int]:
    """(spans of the text and of all its layers, start of the first compressed stretch that goes on after it).

    known: results by text, also that of a text under work, which stays empty until it is done.
    """
    name = hashlib.sha256(text.encode("utf-8", "surrogatepass")).digest()
    if name in known:
        return known[name]
    known[name] = set(), len(text)
    found, begun = set(base_spans(text)), len(text)
    work, seen = [Layer(text, np.arange(len(text)), np.arange(1, len(text) + 1))], set()
    while work:
        layer = work.pop()
        raw, at = layer.text.encode("latin-1", "replace"), 0
        while m := _PACKED.search(raw, at):
            kinds, end, done = _kinds_inflated(raw, m.start(), known)
            found |= {(int(layer.starts[m.start()]), kind, int(layer.ends[min(end, len(raw)) - 1])) for kind in kinds}
            if done is False:
                begun = min(begun, int(layer.starts[m.start()]))
            at = end if done else m.start() + 1
        inner = [x for x in (_escapes(layer, _PERCENTS, _from_percents, 3), _escapes(layer, _ESCAPE, _from_escape), _escapes(layer, _WIDE, _from_wide, 2)) if x]
        for new in (*inner, *_from_base64(layer)):
            if not new.text or (key := (hashlib.sha256(new.text.encode("utf-8", "surrogatepass")).digest(), int(new.starts[0]), int(new.ends[-1]))) in seen:
                continue
            seen.add(key)
            work.append(new)
            found |= {(int(new.starts[a]), kind, int(new.ends[b - 1])) for a, kind, b in base_spans(new.text)}
    known[name] = found, begun
    return known[name]


def all_spans(text: str) -> tuple[list[tuple[int, int, int]], list[tuple[int, int, int]]]:
    """(base spans, base and decoded spans) of one text, each sorted."""
    base = base_spans(text)
    if not (_encoded(text) or next(_runs(text), None)):
        return base, base
    # a decoded match that lies in a base span of its kind is that span, seen through an encoding
    extra = [s for s in _decoded(text, {})[0].difference(base) if not any(k == s[1] and a <= s[0] and s[2] <= b for a, k, b in base)]
    # and one that lies in a longer one is a part of it, such as a line of wrapped base64
    extra = [s for s in extra if not any(k == s[1] and (a, b) != (s[0], s[2]) and a <= s[0] and s[2] <= b for a, k, b in extra)]
    return base, sorted([*base, *extra])


def _named(spans: list[tuple[int, int, int]]) -> str:
    return ",".join(f"{KINDS[k]}:{a}:{b}" for a, k, b in spans)


def _scan(batches):
    for batch in batches:
        both = [all_spans(t or "") for t in batch.column(1).to_pylist()]
        count = lambda kind: pa.array([sum(k == kind for _, k, _ in base) for base, _ in both], pa.int64())  # noqa: E731, B023
        yield pa.RecordBatch.from_arrays(
            [batch.column(0), *(count(i) for i in range(len(KINDS))), pa.array([hashlib.sha256(_named(b).encode()).hexdigest() for b, _ in both], pa.string()), pa.array([_named(s) for _, s in both], pa.string())],
            names=["doc_id", *(f"n_{k}" for k in KINDS), "base_sha256", "spans"],
        )


def scan(docs: DataFrame) -> DataFrame:
    """doc_id, counts of base spans, base_sha256, spans (base and decoded) for each row.

    Null and empty texts have no spans; repeated rows are scanned one by one; an empty table gives
    no rows; extra columns are not looked at.
    """
    return docs.select("doc_id", "text").mapInArrow(_scan, "doc_id long, n_assign long, n_access long, n_hex long, base_sha256 string, spans string")


def redacted(text: str, mask: str = "[SECRET]") -> str:
    out, end = [], 0
    for a, _, b in all_spans(text)[1]:
        if a >= end:
            out += [text[end:a], mask]
        end = max(end, b)
    return "".join([*out, text[end:]])


def redact(docs: DataFrame, mask: str = "[SECRET]") -> DataFrame:
    """docs with every found span of ``text`` replaced by mask; n_chars, where there is one, follows.

    All rows and columns stay; null texts stay null; clean texts stay as they are.
    """
    names, at = docs.columns, docs.columns.index("text")

    def mend(batches):
        for batch in batches:
            columns = list(batch.columns)
            columns[at] = pa.array([None if t is None else redacted(t, mask) for t in columns[at].to_pylist()], pa.string())
            yield pa.RecordBatch.from_arrays(columns, names=names)

    out = docs.mapInArrow(mend, docs.schema)
    return out.withColumn("n_chars", F.char_length("text").cast(docs.schema["n_chars"].dataType)) if "n_chars" in names else out


def op9_decoding_secret_scan(spark: SparkSession, sf_dir: str) -> DataFrame:
    return scan(table(spark, sf_dir, "documents"))
