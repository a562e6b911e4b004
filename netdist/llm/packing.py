"""Cost-balanced sequence packing.

A document of n ids fills n // capacity whole sequences; its rest is packed. Rests are taken in
descending order and each goes to the sequence of least attention cost (linear plus quadratic in
piece length) that has token capacity left, cut where it overflows. A bucket's sequences have
exactly as many places as it has ids: full ones, and a tail in powers of two, so nothing is padded.

Tokenising and the cut into whole sequences happen in one scan; only rests travel, as two bytes
an id where the vocabulary allows. Buckets are hashes of row numbers with a fixed expected number of
documents, so a packing task has bounded memory at any size of the corpus.
"""

from __future__ import annotations

import heapq
import json
import zlib

import numpy as np
import pyarrow as pa
from pyspark.sql import DataFrame, SparkSession, functions as F

from netdist.llm.common import table

CAPACITY, END_ID, ROWS_PER_BUCKET = 2048, 1, 4000
#: Rows whose ids a tokenising task holds and hands on together.
ROWS_AT_ONCE = 500
#: Cost of a piece of n tokens: LINEAR * n + QUADRATIC * n * n (a block of attention).
LINEAR, QUADRATIC = 1.0, 1.0 / 2048

SCHEMA = "doc_id long, start long, length long, ids_crc32 long, doc_tokens long, sequence_id long, offset long"
_LOADED: dict[str, object] = {}


def default_tokenizer() -> str:
    from netdist import _tokenizer_assets

    return _tokenizer_assets.path("byte_bpe_50k.json")


def tokenizer(path: str):
    """A function from a text to its ids, by the tokenizers file at path with add_special_tokens=False.

    A byte-level BPE file whose ids follow its merge order is run by an equal, faster encoder over
    the same vocabulary; probes against the file's own library guard that. Other files, texts that
    hold one of the file's added tokens, and texts on which the fast encoder gives up go through
    the library itself.
    """
    if path not in _LOADED:
        from tokenizers import Tokenizer

        slow = Tokenizer.from_file(path)
        plain = lambda text: slow.encode(text, add_special_tokens=False).ids
        _LOADED[path] = _guarded(_fast(path), plain, [t.content for t in slow.get_added_tokens_decoder().values()])
    return _LOADED[path]


PROBES = (
    "It's 12 o'clock;  naïve cafés\n\n\tcost 3.50€, don't they? 你好 ",
    "  two  spaces\u00a0\u200b\r\n\r\n a\tb \x00\x1c\x85 I'LL we'Ve ²³½ Ⅷ x" + "y" * 50,
    "مرحبا 👩‍👩‍👧 e\u0301 ﬁ \U0010ffff ....???!!! ---==== 1234567890 {}[]<|>",
    "",
)


def _guarded(fast, plain, added: list[str]):
    """fast where it is right, else plain."""
    if fast is None or any(list(fast(p)) != plain(p) for p in PROBES):
        return plain

    def encode(text: str):
        if any(token in text for token in added):
            return plain(text)
        try:
            return fast(text)
        except BaseException as e:
            if type(e).__name__ != "PanicException":  # what the fast encoder raises where it gives up; no Exception
                raise
            return plain(text)

    return encode


def _fast(path: str):
    from netdist import _tokenizer_assets
    import tiktoken

    with open(path, encoding="utf-8") as f:
        spec = json.load(f)
    model = spec["model"]
    if model["type"] != "BPE" or spec.get("normalizer") or (spec.get("pre_tokenizer") or {}).get("type") != "ByteLevel" or spec["pre_tokenizer"].get("add_prefix_space"):
        return None
    shown = [c for c in range(256) if 33 <= c <= 126 or 161 <= c <= 172 or 174 <= c <= 255]
    byte_of = {chr(c): c for c in shown} | {chr(256 + k): c for k, c in enumerate(c for c in range(256) if c not in shown)}
    special = {x["content"] for x in spec.get("added_tokens", [])}
    ranks = {bytes(byte_of[c] for c in word): i for word, i in model["vocab"].items() if word not in special}
    return tiktoken.Encoding("file", pat_str=_tokenizer_assets.PATTERN, mergeable_ranks=ranks, special_tokens={}).encode_ordinary


def capacities(tokens: int, capacity: int = CAPACITY) -> list[int]:
    """Sequence sizes that hold exactly so many ids: full ones, then powers of two."""
    tail = tokens % capacity
    return [capacity] * (tokens // capacity) + [1 << k for k in range(capacity.bit_length() - 1, -1, -1) if tail >> k & 1]


def assign(lengths: list[int], capacity: int = CAPACITY) -> list[tuple[int, int, int, int, int]]:
    """(piece, start in it, length, sequence, offset) of a cost-balanced packing of pieces."""
    rooms = capacities(sum(lengths), capacity)
    open_ = [(0.0, s) for s in range(len(rooms))]
    filled = [0] * len(rooms)
    todo = [(-n, p, 0) for p, n in enumerate(lengths) if n]
    heapq.heapify(todo)
    out = []
    while todo:
        n, piece, start = heapq.heappop(todo)
        cost, s = heapq.heappop(open_)
        take = min(-n, rooms[s] - filled[s])
        out.append((piece, start, take, s, filled[s]))
        filled[s] += take
        if filled[s] < rooms[s]:
            heapq.heappush(open_, (cost + LINEAR * take + QUADRATIC * take * take, s))
        if take < -n:
            heapq.heappush(todo, (n + take, piece, start + take))
    return out


def pack(docs: DataFrame, path: str, capacity: int = CAPACITY, end_id: int = END_ID) -> DataFrame:
    """Packs every row of docs; returns one row for each piece (SCHEMA).

    Null and empty texts have the end id alone; very long texts make many whole sequences;
    repeated rows are packed one by one; an empty table gives no rows; extra columns are not
    looked at. sequence_id is unique, not gapless; offsets in a sequence are gapless from 0.
    Strings of the file's added tokens in a text give the ids its library gives them. Rows are
    dealt to buckets by their place in the scan, so no id, length or repeated row makes a large
    bucket; docs should be a stored table, which a lost executor's tasks read again in the same order.
    """
    buckets = max(1, -(-docs.count() // ROWS_PER_BUCKET))

    def tokenise(batches):
        encode = tokenizer(path)
        for batch in (whole.slice(at, ROWS_AT_ONCE) for whole in batches for at in range(0, whole.num_rows, ROWS_AT_ONCE)):
            out: dict[str, list] = {k: [] for k in ("bucket", "doc_id", "start", "length", "crc", "doc_tokens", "ids")}
            for bucket, doc, text in zip(*(c.to_pylist() for c in batch.columns)):
                ids = np.array([*(encode(text) if text else ()), end_id], dtype="<u4")
                for a in range(0, len(ids), capacity):
                    part = ids[a : a + capacity]
                    whole = len(part) == capacity
                    small = part.astype("<u2") if not whole and part.max() < 1 << 16 else part
                    for k, v in (("bucket", bucket), ("doc_id", doc), ("start", a), ("length", len(part)), ("crc", zlib.crc32(part.tobytes()) if whole else None), ("doc_tokens", len(ids)), ("ids", None if whole else small.tobytes())):
                        out[k].append(v)
            yield pa.RecordBatch.from_arrays([pa.array(out[k], t) for k, t in zip(out, (pa.int32(), pa.int64(), pa.int64(), pa.int64(), pa.int64(), pa.int64(), pa.binary()))], names=list(out))

    def fill(group: pa.Table) -> pa.Table:
        rows = [r for r in group.to_pylist()]
        if not rows:
            return pa.Table.from_pylist([], result)
        base = rows[0]["bucket"] << 32
        whole = sorted((r for r in rows if r["ids"] is None), key=lambda r: (r["doc_id"] is None, r["doc_id"], r["start"]))
        rest = sorted((r for r in rows if r["ids"] is not None), key=lambda r: (-r["length"], r["doc_id"] is None, r["doc_id"]))
        out = [(r["doc_id"], r["start"], r["length"], r["crc"], r["doc_tokens"], base + k, 0) for k, r in enumerate(whole)]
        for p, a, n, s, offset in assign([r["length"] for r in rest], capacity):
            r = rest[p]
            ids = np.frombuffer(r["ids"], "<u2" if len(r["ids"]) == 2 * r["length"] else "<u4")[a : a + n]
            out.append((r["doc_id"], r["start"] + a, n, zlib.crc32(ids.astype("<u4").tobytes()), r["doc_tokens"], base + len(whole) + s, offset))
        return pa.Table.from_arrays([pa.array(c, pa.int64()) for c in zip(*out)], schema=result)

    result = pa.schema([(x.split()[0], pa.int64()) for x in SCHEMA.split(", ")])
    rows = docs.select(F.pmod(F.xxhash64(F.monotonically_increasing_id()), F.lit(buckets)).cast("int").alias("bucket"), "doc_id", "text")
    pieces = rows.mapInArrow(tokenise, "bucket int, doc_id long, start long, length long, crc long, doc_tokens long, ids binary")
    return pieces.groupBy("bucket").applyInArrow(fill, SCHEMA)


def op5_cost_balanced_packing(spark: SparkSession, sf_dir: str) -> DataFrame:
    return pack(table(spark, sf_dir, "documents"), default_tokenizer())
