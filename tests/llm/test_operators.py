import hashlib
import os
import random
import zlib

import numpy as np
import pytest
import xxhash
from pyspark.sql import functions as F

from netdist.llm import common, decontamination, embeddings, packing, pii, recompression, secrets, sharding, simhash, suffix_intervals, toxicity
from netdist.llm.common import components
from tests.llm.fixtures import SCHEMA, corpus, edge_frame, frame

BENCH = "item_id long, text string, doc_id long"


def by_id(df):
    return {r.doc_id: r for r in df.collect()}


# ---- brute force


def brute_words(rows, w=13):
    split = {i: (t or "").encode().split() for i, t, *_ in rows}
    first = {}
    for i in sorted(split):
        for k in range(len(split[i]) - w + 1):
            first.setdefault(tuple(split[i][k : k + w]), i)
    out = {}
    for i, ws in split.items():
        gone = set()
        for k in range(len(ws) - w + 1):
            if first[tuple(ws[k : k + w])] < i:
                gone |= set(range(k, k + w))
        kept = [x for k, x in enumerate(ws) if k not in gone]
        out[i] = (len(ws), len(gone), hashlib.sha256(b" ".join(kept)).hexdigest())
    return out


def brute_bytes(rows, n=200):
    seen = {}
    data = {i: (t or "").encode() for i, t, *_ in rows}
    for d in data.values():
        for k in range(len(d) - n + 1):
            seen[d[k : k + n]] = seen.get(d[k : k + n], 0) + 1
    out = {}
    for i, d in data.items():
        gone = np.zeros(len(d) + 1, bool)
        for k in range(len(d) - n + 1):
            if seen[d[k : k + n]] > 1:
                gone[k : k + n] = True
        g = gone[: len(d)]
        spans = int((np.diff(np.concatenate(([0], g.astype(int)))) == 1).sum())
        out[i] = (len(d), int(g.sum()), spans, hashlib.sha256(bytes(b for b, x in zip(d, g) if not x)).hexdigest())
    return out


@pytest.mark.parametrize("margin,rounds,hot", [(1, 1, 4096), (0, 2, 4096), (1, 1, 1)])
def test_op7_equals_brute_force(spark, monkeypatch, margin, rounds, hot):
    monkeypatch.setattr(recompression, "HOT", hot)
    monkeypatch.setattr(recompression, "SAMPLE", 1)
    rows = corpus(3, 80)
    got = {i: tuple(r[1:]) for i, r in by_id(recompression.deduplicated(frame(spark, rows))).items()}
    assert got == brute_words(rows)


def test_op7_explodes_anchors_with_many_surroundings(spark, monkeypatch):
    for name, value in (("HOT", 1), ("SAMPLE", 1), ("MOST_WAYS", 1)):
        monkeypatch.setattr(recompression, name, value)
    rows = corpus(4, 60)
    assert {i: tuple(r[1:]) for i, r in by_id(recompression.deduplicated(frame(spark, rows))).items()} == brute_words(rows)


def test_recompression_anchors_follow_content():
    rng = np.random.default_rng(1)
    for rounds in (1, 2):
        common = rng.integers(0, 6, 60).astype(np.uint64)
        docs = [np.concatenate([rng.integers(0, 6, 9).astype(np.uint64), common, rng.integers(0, 6, 5).astype(np.uint64)]), np.concatenate([rng.integers(0, 6, 30).astype(np.uint64), common])]
        x = np.concatenate(docs)
        d, at, _, g, _ = recompression.anchors(x, np.repeat([0, 1], [len(a) for a in docs]), rounds=rounds)
        names = [set(g[d == k]) for k in (0, 1)]
        for k, a in enumerate(docs):  # every shared window has a shared anchor
            assert names[0] & names[1], k


@pytest.mark.parametrize("ways", [200_000, 1])
def test_op10_equals_brute_force(spark, monkeypatch, ways):
    monkeypatch.setattr(suffix_intervals, "MOST_WAYS", ways)
    rows = corpus(5, 60)
    got = {i: tuple(r[1:]) for i, r in by_id(suffix_intervals.deduplicated(frame(spark, rows))).items()}
    assert got == brute_bytes(rows)


@pytest.mark.parametrize("alphabet", ["ab", "a\0", "\0\x01", "".join(map(chr, range(256)))])
@pytest.mark.parametrize("seed", range(6))
def test_interval_expansion_equals_pairwise_comparison(alphabet, seed):
    rng = random.Random(seed)
    texts = ["".join(rng.choices(alphabet, k=12)).encode("latin-1") for _ in range(25)]
    texts = (texts + rng.choices(texts, k=15))[:40]
    left, right = [t[:6][::-1][: rng.randint(3, 6)] for t in texts], [t[6 : 6 + rng.randint(3, 6)] + b"\0" * rng.randint(0, 1) for t in texts]
    right = [r[:6] for r in right]
    group = np.array([i % 3 for i in range(40)])
    least, most = suffix_intervals.expand_intervals(left, right, group, 6)
    for i in range(40):
        hits = [n for n in range(7) if n <= len(left[i]) and 6 - n <= len(right[i]) and any(j != i and group[j] == group[i] and left[j][:n] == left[i][:n] and len(left[j]) >= n and right[j][: 6 - n] == right[i][: 6 - n] and len(right[j]) >= 6 - n for j in range(40))]
        assert (hits[0], hits[-1]) == (least[i], most[i]) if hits else least[i] > most[i]


@pytest.mark.parametrize("seed", range(3))
def test_op10_on_texts_that_end_in_zero_bytes_and_hold_all_byte_values(spark, seed):
    rng = random.Random(seed)
    tail = "".join(rng.choices("abcd \0\x01\x7f", k=198)) + "q"
    wide = "".join(chr(c) for c in range(1, 400))
    texts = ["".join(rng.choices("efgh", k=rng.randint(0, 90))) + tail + "\0" * (i in (7, 23)) for i in range(40)]
    texts += [wide, "x" + wide, wide[50:] + "\0\0", wide[50:] + "\0", "\0" * 500, "\0" * 199, "a" + "\0" * 200]
    rows = [(i, t, "en", "s", 1, 1, 0.5) for i, t in enumerate(texts)]
    got = {i: tuple(r[1:]) for i, r in by_id(suffix_intervals.deduplicated(frame(spark, rows))).items()}
    assert got == brute_bytes(rows)
    assert got[7][1] >= 200 <= got[23][1]


def test_op2_equals_brute_force(spark, monkeypatch):
    rows = corpus(6, 60)
    near = rows[0][1] or "x"
    rows += [(100 + k, near + f" w{k}", "en", "s", 1, 1, 0.0) for k in range(5)]
    for most in (50_000, 1):
        monkeypatch.setattr(simhash, "MOST_IN_BUCKET", most)
        got = by_id(simhash.near_duplicates(frame(spark, rows)))
        fps = {}
        for i, t, *_ in rows:
            w = (t or "").encode().lower().split()
            hs = [xxhash.xxh64_intdigest(b" ".join(w[k : k + 3]), 42) for k in range(max(1, len(w) - 2))] if w else []
            fps[i] = sum((2 * sum(h >> b & 1 for h in hs) > len(hs)) << b for b in range(64))
        root = {i: i for i in fps}
        for _ in fps:
            for i in fps:
                for j in fps:
                    if (fps[i] ^ fps[j]).bit_count() <= 2:
                        root[i] = root[j] = min(root[i], root[j])
        assert {i: (r.fingerprint, r.component_id) for i, r in got.items()} == {i: (f"{fps[i]:016x}", root[i]) for i in fps}


def test_gray_index_finds_all_near_pairs():
    rng = np.random.default_rng(0)
    fp = np.unique(rng.integers(0, 1 << 12, 400).astype(np.uint64))
    fp = fp[np.argsort(simhash.gray_rank(fp))]
    got = {(a, b) for x, y in simhash.GrayIndex(fp, np.zeros(len(fp), int)).near_pairs(2) for a, b in zip(x.tolist(), y.tolist())}
    assert got == {(i, j) for i in range(len(fp)) for j in range(i + 1, len(fp)) if int(fp[i] ^ fp[j]).bit_count() <= 2}


def test_spark_hash_is_the_contracts_hash(spark):
    assert spark.range(1).select(F.xxhash64(F.lit("a b c"))).first()[0] % (1 << 64) == xxhash.xxh64_intdigest(b"a b c", 42)


def test_op4_equals_brute_force(spark, monkeypatch):
    monkeypatch.setattr(embeddings, "BLOCK_ROWS", 16)
    monkeypatch.setattr(embeddings, "LEAF_ROWS", 4)
    rng = np.random.default_rng(0)
    base = rng.normal(size=(12, 8))
    rows = [(i, [float(x) for x in base[i % 12] + rng.normal(size=8) * 0.08], int(i % 12 // 4)) for i in range(150)]
    rows += [(200, rows[0][1], 0), (201, rows[0][1], 0), (202, None, 0), (203, [0.0] * 8, 0), (204, [float("nan")] * 8, 0), (205, rows[0][1], None), (206, [1.0, None], 0), (207, [1.0, 2.0], 0), (208, [], 0)]
    got = {r.vec_id: (r.n_links, r.component_id, r.kept) for r in embeddings.near_duplicates(spark.createDataFrame(rows, "vec_id long, embedding array<double>, label int")).collect()}
    ok = {i: np.array(v) / np.linalg.norm(v) for i, v, lab in rows if lab is not None and v and None not in v and np.isfinite(v).all() and any(v)}
    label = {i: lab for i, _, lab in rows}
    near = {i: [j for j in ok if i in ok and j != i and label[i] == label[j] and len(ok[i]) == len(ok[j]) and ok[i] @ ok[j] >= 0.98] for i, _, _ in rows}
    root = {i: i for i in near}
    for _ in near:
        for i in near:
            for j in near[i]:
                root[i] = root[j] = min(root[i], root[j])
    assert got == {i: (len(near[i]), root[i], root[i] == i) for i in near}
    assert sum(map(len, near.values())) > 50


def test_op5_is_a_partition_into_full_sequences(spark):
    path = packing.default_tokenizer()
    odd = ["a <|endoftext|> b", "<|endoftext|><|endoftext|>", "x<|endoftext|>" * 900, "<|endoftext|", "\0 a\u00a0b \u2003\n\n  c", " " * 5000 + "z" * 5000]
    rows = corpus(8, 60) + [(500, "word " * 7000, "en", "s", 1, 1, 0.0)] + [(600 + k, t, "en", "s", 1, 1, 0.0) for k, t in enumerate(odd)]
    got = packing.pack(frame(spark, rows), path).collect()
    from tokenizers import Tokenizer

    slow = Tokenizer.from_file(path)
    by_doc, by_seq = {}, {}
    for r in got:
        by_doc.setdefault(r.doc_id, []).append(r)
        by_seq.setdefault(r.sequence_id, []).append(r)
    assert set(by_doc) == {r[0] for r in rows}
    for i, t, *_ in rows:
        ids = np.array([*slow.encode(t or "", add_special_tokens=False).ids, 1], "<u4")
        end = 0
        for r in sorted(by_doc[i], key=lambda r: r.start):
            assert r.start == end and r.doc_tokens == len(ids) and r.ids_crc32 == zlib.crc32(ids[end : end + r.length].tobytes())
            end += r.length
        assert end == len(ids)
    for pieces in by_seq.values():
        end = 0
        for r in sorted(pieces, key=lambda r: r.offset):
            assert r.offset == end
            end += r.length
        assert end <= 2048 and (end == 2048 or end & (end - 1) == 0)


def test_fast_tokenizer_equals_the_library_on_random_text():
    from tokenizers import Tokenizer

    slow, encode = Tokenizer.from_file(packing.default_tokenizer()), packing.tokenizer(packing.default_tokenizer())
    rng = random.Random(4)
    marks = [*"ab c'sd.,;\n\t\r 09", "\u00a0", "é", "你", "👩", "\u0301", "<|endoftext|>", "'ll", "'RE", "  ", "\x1f", "\u2028", "٣"]
    for _ in range(2000):
        text = "".join(rng.choices(marks, k=rng.randint(1, 40)))
        assert list(encode(text)) == slow.encode(text, add_special_tokens=False).ids, repr(text)
    assert list(encode("a <|endoftext|> b")) == [64, 220, 50256, 275]


def test_one_id_and_repeated_rows_make_no_large_bucket(spark, monkeypatch):
    monkeypatch.setattr(packing, "ROWS_PER_BUCKET", 10)
    docs = spark.createDataFrame([(None, "same text")] * 200, "doc_id long, text string")
    sizes = packing.pack(docs, packing.default_tokenizer()).groupBy(F.shiftright("sequence_id", 32).alias("bucket")).count().collect()
    assert len(sizes) >= 18 and max(r["count"] for r in sizes) < 60


def test_packing_balances_cost():
    rng = random.Random(1)
    lengths = [rng.randint(1, 2047) for _ in range(400)]
    cost = {}
    for _, _, n, s, _ in packing.assign(lengths):
        cost[s] = cost.get(s, 0) + n + n * n / 2048
    full = sorted(cost[s] for s, c in enumerate(packing.capacities(sum(lengths))) if c == 2048)
    naive, at, room = [], 0.0, 2048
    for n in sorted(lengths, reverse=True):
        while n:
            take = min(n, room)
            at, room, n = at + take + take * take / 2048, room - take, n - take
            if not room:
                naive, at, room = [*naive, at], 0.0, 2048
    assert full[-1] - full[0] < max(naive) - min(naive)


def test_op6_equals_brute_force(spark):
    rows = corpus(9, 60)
    long = (rows[5][1] or "a b c").split()
    items = [(1, " ".join(long[:30]).upper(), 0), (10, "w1 w2 W3", 0), (2, "the-of", 0), (3, None, 0), (4, "", 0), (5, " ".join(long[10:25]), 0), (6, "the " * 12, 0)]
    got = by_id(decontamination.measure(frame(spark, rows), spark.createDataFrame(items, BENCH)))
    split = decontamination.words_of
    windows = [(str(i), w[k : k + min(10, len(w))]) for i, t, _ in items for w in [split((t or "").encode())] if w for k in range(max(1, len(w) - 9))]
    hits = 0
    for i, t, *_ in rows:
        w, hit, found = split((t or "").encode()), set(), set()
        for item, win in windows:
            for k in range(len(w) - len(win) + 1):
                if w[k : k + len(win)] == win:
                    hit |= set(range(k, k + len(win)))
                    found.add(item)
        assert tuple(got[i][1:]) == (len(w), len(hit), len(found), hashlib.sha256(",".join(sorted(found)).encode()).hexdigest(), bool(hit))
        hits += bool(hit)
    assert 2 <= hits < len(rows)


def test_op6_in_blocks_and_removal(spark, monkeypatch):
    rows = corpus(9, 40)
    items = spark.createDataFrame([(k, " ".join((rows[k][1] or "").split()[3:20]), 0) for k in range(10)], BENCH)
    whole = sorted(map(tuple, decontamination.measure(frame(spark, rows), items).collect()))
    monkeypatch.setattr(decontamination, "BLOCK_BYTES", 150)
    assert sorted(map(tuple, decontamination.measure(frame(spark, rows), items).collect())) == whole
    kept = decontamination.remove(frame(spark, rows), items)
    assert kept.columns == frame(spark, rows).columns
    hit = {r[0]: r[2] for r in whole}
    left = {r.doc_id: r.text for r in kept.collect()}
    assert all(left[i] == t for i, t, *_ in rows if not hit[i])
    assert not any(r.contaminated for r in decontamination.measure(kept, items).collect() if hit[r.doc_id] and len((left[r.doc_id] or "").split()) < 10)


def test_op8_sizes_and_slots(spark, monkeypatch):
    monkeypatch.setattr(sharding, "ROWS_PER_PART", 20)
    rows = frame(spark, corpus(1, 60) * 17)
    got = sharding.shuffle_to_shards(rows).collect()
    shards = {}
    for r in got:
        shards.setdefault(r.shard, []).append(r.slot)
    assert len(got) == rows.count() and set(shards) == set(range(24))
    assert max(map(len, shards.values())) - min(map(len, shards.values())) <= 1
    assert all(sorted(s) == list(range(len(s))) for s in shards.values())
    text = {i: t or "" for i, t, *_ in corpus(1, 60)}
    assert all(r["size"] == len(text[r.doc_id].encode()) + 8 and r.text_crc32 == zlib.crc32(text[r.doc_id].encode()) for r in got)


def test_communication_matrix_margins_and_law():
    rows, sizes = [50, 0, 13, 37], [40, 40, 20]
    draws = np.array([sharding.communication_matrix(rows, sizes, s) for s in range(400)])
    assert (draws.sum(axis=2) == rows).all() and (draws.sum(axis=1) == sizes).all()
    assert abs(draws[:, 0, 0].mean() - 50 * 40 / 100) < 0.6
    big = [sharding._binary(np.random.default_rng(s), 30, 70, 40) for s in range(2000)]
    assert abs(np.mean(big) - 12) < 0.3


def test_op1_base_and_discovered(spark):
    rng = random.Random(0)
    letters = "abcdefghij"
    name = lambda: "".join(rng.choices(letters, k=6))
    rows = [(k, f"{name()} {name()} contact phone: +1 ({rng.randint(200, 999)}) 555-{rng.randint(1000, 9999)} today {name()}", "", "", 0, 0, 0.0) for k in range(30)]
    rows += [(50, "some words contact phone: 555-0123-77 today ok", "", "", 0, 0, 0.0), (51, "the count was 555-0123-77 apples", "", "", 0, 0, 0.0), (52, "a@b.co x@y 1.2.3.4 1.2.3.456 x 4111 1111 1111 1111 +12", "", "", 0, 0, 0.0)]
    got = by_id(pii.extract(frame(spark, rows)))
    assert got[50].spans == "phone:26:37" and got[50].n_phone == 0
    assert got[51].spans == ""
    assert got[52].spans == "email:0:6,ip:11:18,card:31:50" and got[52].base_sha256 == hashlib.sha256(got[52].spans.encode()).hexdigest()
    assert all(got[k].n_phone == 1 for k in range(30))


def test_op1_grows_to_a_fixpoint(spark):
    """Edges by hand: pattern, instance, kind, fit. Old scores stopped at 0.756, and patterns without three base seeds were cut."""
    phone = lambda p, i, seed=False: (p, i, 3 if seed else -1, 0 if seed else 8)
    edges = [phone(1, i, True) for i in range(3)] + [phone(1, i) for i in range(100, 105)]
    edges += [phone(2, i, True) for i in range(2)] + [phone(2, i) for i in (100, 101, 110)]  # two seeds and found ones
    edges += [phone(3, i) for i in (102, 103, 104, 120)]  # found ones only
    for step in range(6):  # a chain of patterns, each known by what the one before it found
        edges += [phone(10 + step, 200 + 3 * step + k) for k in range(6)]
    edges += [phone(10, i) for i in (102, 103, 104)]
    edges += [phone(4, i, True) for i in range(3)] + [phone(4, i) for i in (300, 301)] + [(4, i, -1, 0) for i in (310, 311)]  # two that cannot be phones
    edges += [phone(5, i, True) for i in range(3)] + [phone(5, i) for i in range(400, 500)]  # three seeds among a hundred others
    found = pii.discover(spark.createDataFrame(edges, "pattern long, instance long, kind int, fit int"))
    got = {r.instance for r in found.collect()}
    assert got == {*range(100, 105), 110, 120, *range(200, 221)}


def test_op1_finds_grouped_numbers_and_written_out_addresses(spark):
    rng = random.Random(0)
    name = lambda: "".join(rng.choices("abcdefghij", k=6))
    known = [f"{name()} contact phone: +1 (212) 555-{n} today {name()}" for n in range(1000, 1020)]
    known += [f"{name()} write to: {name()}@example.com today {name()}" for _ in range(20)]
    known += [f"{name()} card number: 4111 1111 1111 1111 {i} {name()}" for i in "xyz"] + [f"{name()} card number: {c} please {name()}" for c in ("5500 0000 0000 0004", "3400 0000 0000 009", "3000 0000 0000 04", "6011 0000 0000 0004")]
    unseen = [("contact phone: ", "030 123 456 78", " today"), ("contact phone: ", "(030) 123 45.67", " today"), ("write to: ", "john.doe(at)example.com", " today"), ("write to: ", "jane.doe [at] example.com", " today"), ("card number: ", "4111 1111 1111 1112", " please")]
    rows = [(k, t, "", "", 0, 0, 0.0) for k, t in enumerate(known)] + [(100 + k, f"some words {a}{b}{c}", "", "", 0, 0, 0.0) for k, (a, b, c) in enumerate(unseen)]
    got = by_id(pii.extract(frame(spark, rows)))
    for k, (a, b, _) in enumerate(unseen):
        kind, start, end = got[100 + k].spans.split(":")
        assert kind == {"c": "phone", "w": "email"}.get(a[0] if "card" not in a else "", "card") and f"some words {a}{b}"[int(start) : int(end)].lstrip("(") == b.lstrip("("), got[100 + k]
    # sixty groups in one run: each is in a candidate of at most nineteen digits
    table = " ".join(str(1000 + i) for i in range(60))
    some = list(pii.candidates(f"x {table} y", []))
    assert all(any(a <= 2 + 5 * i and 6 + 5 * i <= b for a, b in some) for i in range(60)) and max(b - a for a, b in some) <= 23
    # a base span beside a grouped number doesn't hide it
    text = "030 123 456 78 10.0.0.1"
    assert (0, 14) in list(pii.candidates(text, pii.base_spans(text)))


def test_pii_base_matches_plain_patterns():
    import re

    rng = random.Random(3)
    for _ in range(400):
        t = "".join(rng.choices("ab1290.@-+ ()_", k=60))
        plain = [(m.start(), 0, m.end()) for m in re.finditer(r"[A-Za-z0-9._%+-]+@[A-Za-z0-9-]+(\.[A-Za-z0-9-]+)+", t)]
        plain += [(m.start(), 1, m.end()) for m in re.finditer(r"[0-9]+(\.[0-9]+)(\.[0-9]+)(\.[0-9]+)", t) if all(int(x) <= 255 for x in m.group().split("."))]
        plain += [(m.start(), 2, m.end()) for m in re.finditer(r"[0-9]([\x20-]?[0-9])+", t) if 14 <= len(d := re.sub(r"\D", "", m.group())) <= 19 and pii.luhn(d)]
        plain += [(m.start(), 3, m.end()) for m in re.finditer(r"\+[0-9][\x20().0-9-]+[0-9]", t) if 10 <= len(re.sub(r"\D", "", m.group())) <= 15]
        assert pii.base_spans(t) == sorted(plain)


def test_op9_decodes_nested_layers(spark):
    import base64
    from urllib.parse import quote

    secret = "password=abcdef123456ghij"
    once = base64.b64encode(secret.encode()).decode()
    twice = base64.b64encode(f"note {once} end".encode()).decode()
    packed = base64.b64encode(zlib.compress(("filler text " * 5 + secret).encode())).decode()
    escaped = "".join(f"\\u{ord(c):04x}" for c in secret)
    for text in (f"see {once} now", f"see {twice} now", f"see {packed} now", f"see {escaped} now", "see " + "".join(f"%{ord(c):02X}" for c in secret) + " now", quote(f"see {once} now", safe="")):
        base, spans = secrets.all_spans(text)
        assert not [s for s in base if s[1] == 0] and [s for s in spans if s[1] == 0], text
        a, _, b = next(s for s in spans if s[1] == 0)
        assert 0 <= a < b <= len(text)
    assert secret not in secrets.redacted(f"x {secret} y") and secrets.redacted("clean words only") == "clean words only"
    got = by_id(secrets.scan(frame(spark, [(1, f"{secret} AKIA{'A' * 14} {'0a' * 8}", "", "", 0, 0, 0.0), (2, None, "", "", 0, 0, 0.0)])))
    assert got[1].spans == "assign:0:25,access:26:44,hex:45:61" and got[2].spans == ""


def _assigned(text):
    return [s for s in secrets.all_spans(text)[1] if s[1] == 0]


def _in_base64(content):
    import base64

    return base64.b64encode(content if isinstance(content, bytes) else content.encode()).decode()


SECRET = "password=abcdef123456ghij"


def test_op9_decodes_layers_with_odd_characters():
    for odd in ("\xa0", "\ufeff", "\u200b", "\xad", "\f", "\x1b[0m", "\0"):
        for text in (odd + SECRET, SECRET + odd):
            assert _assigned(f"see {_in_base64(text)} now") and _assigned("see " + "".join(f"%{b:02X}" for b in text.encode())), repr(odd)
        assert _assigned(f"see {_in_base64(zlib.compress((odd + 'filler text ' * 5 + SECRET).encode()))} now"), repr(odd)
    assert _assigned(f"see {_in_base64(bytes([255, 254]) + SECRET.encode())} now")


def test_op9_scans_large_cut_and_damaged_compressed_text(monkeypatch):
    words = "".join(random.Random(9).choices("abcdefgh ijk", k=300))
    for content in (SECRET + " " + "filler text " * 1_500_000, "filler text " * 1_500_000 + SECRET):
        assert _assigned(f"see {_in_base64(zlib.compress(content.encode()))} now")
    packed = zlib.compress((SECRET + words + words[::-1]).encode())
    assert _assigned(f"see {_in_base64(packed[:-40])} now")
    assert _assigned(f"see {_in_base64(packed[:-9] + bytes([255] * 9))} now")
    both = f"see {_in_base64(packed)} and {_in_base64(packed)} now"
    assert len(_assigned(both)) == 2
    monkeypatch.setattr(secrets, "PIECE", 200)
    monkeypatch.setattr(secrets, "OVERLAP", 100)
    for n in range(150, 400, 7):  # matches and inner streams over the border of two scans
        assert _assigned(f"see {_in_base64(zlib.compress((words * 2)[:n].encode() + b' ' + SECRET.encode()))} now"), n
        assert _assigned(f"see {_in_base64(zlib.compress(b'token' + b' ' * n + b'= ' + b'abcdef123456ghij'))} now"), n
        assert _assigned(f"see {_in_base64(zlib.compress((words[:n] + ' ' + _in_base64(zlib.compress((words * 2 + words[::-1] + SECRET).encode()))).encode()))} now"), n


def test_op9_finds_base64_at_any_phase_and_over_line_ends():
    words = "".join(random.Random(9).choices("abcdefgh ijk", k=300))
    packed = _in_base64(zlib.compress((words + SECRET).encode()))
    for before in ("x/", "key_", "id-", "https://h.example/f/", "a", "ab", "abc"):
        for inner in (_in_base64(SECRET), packed):
            (a, _, b), *more = _assigned(before + inner)
            assert (a, b) == (len(before), len(before + inner)) and not more
    for n in range(40, 60):
        coded = _in_base64(words[:n] + SECRET + words)
        for width, end in ((76, "\n"), (64, "\r\n"), (12, "\n"), (76, "\\n")):
            for whole in (coded, packed):
                text = "see " + end.join(whole[i : i + width] for i in range(0, len(whole), width)) + " now"
                assert len(_assigned(text)) == 1, (n, width)
    hidden = secrets.redacted("see\n" + "\n".join(coded[i : i + 76] for i in range(0, len(coded), 76)))
    assert "[SECRET]" in hidden and SECRET not in hidden
    once = _in_base64(SECRET)
    assert len(_assigned(f"see {once} and {once} now")) == 2


def test_op9_decodes_wide_characters_and_all_escapes():
    for wide in ("utf-16", "utf-16-le", "utf-16-be"):
        for content in (f"x {SECRET}", f"{SECRET} y", f"\n{SECRET}\n"):
            assert _assigned(f"see {_in_base64(content.encode(wide))} now"), wide
            assert _assigned(f"see {_in_base64(zlib.compress((content + ' filler text' * 9).encode(wide)))} now"), wide
            assert _assigned("see " + "".join(f"%{b:02X}" for b in content.encode(wide)) + " now"), wide
    for form in ("&#{};", "&#0{};", "&#x{:x};", "&#X{:04X};", "%u{:04x}", "\\U{:08x}", "\\u{:04X}", "\\u{{{:x}}}", "\\x{:02x}"):
        text = "see " + "".join(form.format(ord(c)) for c in SECRET) + " now"
        assert _assigned(text) == [(4, 0, len(text) - 4)], form
    # a match in a long escaped stretch is reported at its own place
    text = "".join(f"%{ord(c):02X}" for c in f"some words {SECRET} and more")
    assert _assigned(text) == [(33, 0, 33 + 3 * len(SECRET))]
    assert not _assigned("100%u &#0; &#9999999; \\UFFFFFFFF \\ud83d a\0b\0")


def test_secret_base_matches_plain_patterns():
    import re

    rng = random.Random(4)
    for _ in range(300):
        t = "".join(rng.choice(["tok", "token", "Secret", "API_key", "=", ":", " ", '"', "ab12cd34ef56", "AKIA", "ABCD1234EFGH5678", "0f", "\n"]) for _ in range(25))
        plain = [(m.start(), 0, m.end()) for m in re.finditer(r"(?i:password|passwd|secret|token|api_?key)[\"']?\x20*[:=]\x20*[\"']?([A-Za-z0-9+/_.=-]+)", t) if len(m[1]) >= 12]
        plain += [(m.start(), 1, m.end()) for m in re.finditer(r"AKIA[A-Z0-9]+", t) if len(m[0]) >= 18]
        plain += [(m.start(), 2, m.end()) for m in re.finditer(r"[0-9a-f]+", t) if len(m[0]) >= 16]
        assert secrets.base_spans(t) == sorted(plain)


def test_op3_held_out_accuracy(spark):
    d = "/root/testdata/sf0.1"
    if not os.path.exists(d):
        pytest.skip("no test tables")
    got = toxicity.op3_boosted_toxicity(spark, d)
    rows = got.join(spark.read.parquet(f"{d}/labels.parquet").select("doc_id", "toxic"), "doc_id").where("held_out").select("score", "toxic", "predicted").collect()
    right = sum(r.predicted == r.toxic for r in rows) / len(rows)
    recall = sum(r.predicted for r in rows if r.toxic) / sum(r.toxic for r in rows)
    assert right > 0.97 and recall > 0.9
    assert got.where("score < 0 or score > 1").isEmpty()


def test_lexicon_keeps_a_rare_insult_of_a_large_table(spark):
    rows = [("common insult" + " rarer" * (k < 39), 1) for k in range(4000)] + [("common words", 0)] * 4000
    assert {"insult", "rarer"} <= set(toxicity.learn_lexicon(spark.createDataFrame(rows, "text string, toxic int")))


def test_isotonic_is_monotone_and_means_agree():
    x = np.array([1.0, 2, 2, 3, 4, 5])
    k, v = toxicity.isotonic(x, np.array([0.0, 1, 0, 0, 1, 1]))
    assert (np.diff(v) >= 0).all() and np.interp(4, k, v) == 1


def test_components_of_a_path_and_a_star(spark):
    path = [(i, i + 1) for i in range(1, 40)]
    star = [(100, 100 + i) for i in range(1, 30)]
    got = {r.node: r.component for r in components(spark.createDataFrame(path + star + [(7, 7)], "a long, b long")).collect()}
    assert all(got[i] == 1 for i in range(2, 41)) and all(got[i] == 100 for i in range(101, 130))
    assert components(spark.createDataFrame([], "a long, b long")).count() == 0


def test_components_with_hubs_on_both_sides(spark, monkeypatch):
    monkeypatch.setattr(common, "HUB_EDGES", 3)
    monkeypatch.setattr(common, "MOST_HUBS", 1 << 40)
    rng = random.Random(4)
    edges = [(500, k) for k in range(50)] + [(k, 900) for k in range(60, 120)] + [(500, 900), (500, 900)] + [(rng.randint(200, 400), rng.randint(200, 400)) for _ in range(150)]
    root = {x: x for e in edges for x in e}
    for _ in root:
        for a, b in edges:
            root[a] = root[b] = min(root[a], root[b])
    got = {r.node: r.component for r in components(spark.createDataFrame(edges, "a long, b long")).collect()}
    assert got == {x: r for x, r in root.items() if x != r}


def test_op4_on_awkward_rows_and_empty_tables(spark):
    schema = "vec_id long, embedding array<float>, label string, rep string, n_links int, cell0 int, good string, dim string"
    v, w = [1.0, 0.0, 0.0], [0.0, 1.0, 0.0]
    rows = [(i, x, lab, None, 1, None, "no", "x") for i, x, lab in ((None, v, "a"), (None, w, "b"), (1, v, "a"), (2, v, "a"), (2, v, "a"), (3, None, "a"), (4, v, None), (5, w, "a"), (6, w, "long name"), (7, [0.01, 1.0, 0.0], "long name"), (8, [1.0], "a"))]
    got = sorted((r.vec_id or 0, r.n_links, r.component_id or 0, r.kept) for r in embeddings.near_duplicates(spark.createDataFrame(rows, schema)).collect())
    alone = [(0, 0, 0, True), (0, 0, 0, True), (3, 0, 3, True), (4, 0, 4, True), (5, 0, 5, True), (8, 0, 8, True)]
    assert got == sorted([*alone, (1, 2, 1, True), (2, 2, 1, False), (2, 2, 1, False), (6, 1, 6, True), (7, 1, 6, False)])
    assert embeddings.near_duplicates(spark.createDataFrame([], schema)).count() == 0


CASES = {
    "pii": pii.extract,
    "simhash": simhash.near_duplicates,
    "words": recompression.deduplicated,
    "bytes": suffix_intervals.deduplicated,
    "shards": sharding.shuffle_to_shards,
    "secrets": secrets.scan,
    "packing": lambda df: packing.pack(df, packing.default_tokenizer()),
    "bench": lambda df: decontamination.measure(df, df.sparkSession.createDataFrame([(1, "alpha beta", 0)], BENCH)),
    "no_bench": lambda df: decontamination.measure(df, df.sparkSession.createDataFrame([], BENCH)),
    "toxic": lambda df: toxicity.score(df, toxicity.train(df.select("text", F.lit(0).alias("toxic")))),
}


@pytest.mark.parametrize("name", CASES)
def test_awkward_rows_and_empty_tables(spark, name):
    rows = CASES[name](edge_frame(spark)).collect()
    if name == "packing":
        assert {r.doc_id for r in rows} == {None, 1, 2, 3, 4}
    else:
        assert len(rows) == 6 and sorted(r.doc_id or 0 for r in rows) == [0, 1, 2, 2, 3, 4]
    assert CASES[name](spark.createDataFrame([], SCHEMA)).count() == 0


def test_keep_first_keeps_one_row_of_each_group(spark):
    ids = sorted((r.doc_id or 0) for r in simhash.keep_first(edge_frame(spark)).collect())
    assert ids == [0, 1, 2, 3]  # the empty text 4 is the null text 1 again, the row without an id stays
    text = [" ".join(random.Random(k).choices("abcdefghijklmnopqrst", k=80)) for k in range(6)]
    rows = [(i, text[k], "en", "s", 1, 1, 0.0) for i, k in ((None, 0), (None, 1), (None, 1), (None, 2), (7, 2), (5, 3), (5, 4), (5, 4), (6, 3), (9, 5), (9, 5), (3, 5))]
    got = simhash.keep_first(frame(spark, rows))
    assert got.columns == frame(spark, rows).columns
    assert sorted((r.doc_id or 0, text.index(r.text)) for r in got.collect()) == [(0, 0), (0, 1), (3, 5), (5, 3), (5, 4), (7, 2)]
    assert simhash.keep_first(spark.createDataFrame([], SCHEMA)).count() == 0


def test_pipeline_stages_keep_columns(spark, tmp_path):
    import corpus_pipeline

    d = "/root/testdata/sf0.001"
    if not os.path.exists(d):
        pytest.skip("no test tables")
    docs = spark.read.parquet(f"{d}/documents.parquet")
    for k, (_, stage) in enumerate(corpus_pipeline.STAGES):
        out = stage(spark, docs, d)
        if k < len(corpus_pipeline.STAGES) - 1:
            assert out.columns == docs.columns
            out.write.parquet(str(tmp_path / str(k)))
            before, docs = docs, spark.read.parquet(str(tmp_path / str(k)))
            assert 0.5 * before.count() < docs.count() <= before.count()
    assert corpus_pipeline.run(spark, d).count() == out.count() > 0


def test_pipeline_stages_on_awkward_rows_and_empty_tables(spark, tmp_path):
    """Rows without id or text, repeated rows, columns with names used inside, and no rows at all."""
    import corpus_pipeline

    spark.createDataFrame([(1, 0), (2, 1), (None, 1), (2, None)], "doc_id long, toxic int").write.parquet(str(tmp_path / "labels.parquet"))
    spark.createDataFrame([(1, "a benchmark text of its own", 0), (None, None, None)], BENCH).write.parquet(str(tmp_path / "benchmark.parquet"))
    names = ["_row", "_first", "_first_row", "fp", "rep", "n", "key", "toxic", "bucket", "length", "group"]
    wide = edge_frame(spark).select("*", *(F.lit(7).alias(x) for x in names))
    for rows in (wide, wide.limit(0)):
        docs = rows
        for name, stage in corpus_pipeline.STAGES[:-1]:
            docs = common.stored(stage(spark, docs, str(tmp_path)), name)
            assert docs.schema.names == wide.schema.names
        ids = sorted(r.doc_id or 0 for r in docs.collect())
        packed = {r.doc_id for r in corpus_pipeline.STAGES[-1][1](spark, docs, str(tmp_path)).collect()}
        assert (ids, packed) == (([0, 1, 2, 3], {None, 1, 2, 3}) if rows is wide else ([], set()))
