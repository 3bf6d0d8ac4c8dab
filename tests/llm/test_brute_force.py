"""Each corpus query against a plain Python version over whole tables."""

import hashlib
import math
import re
import unicodedata
import zlib
from collections import Counter, defaultdict

import numpy as np
import pyarrow.parquet as pq
import pytest
import xxhash

from grainwise.llm import bpe, chat_format, fingerprints, line_dedup, media, mixing, near_copies, quality, queries, sharding, simhash_dedup, substring_dedup

WORD = re.compile(r"[^\x20\x09-\x0D]+")
WHITE = " \t\n\x0b\x0c\r"
LOWER = str.maketrans("ABCDEFGHIJKLMNOPQRSTUVWXYZ", "abcdefghijklmnopqrstuvwxyz")
sha = lambda s: hashlib.sha256(s.encode()).hexdigest()

#: Nulls, empty and repeated texts and rows, ties, wide white space, control strings, a long text, columns with clashing names.
HARD = [
    (1, None, "en", "a", 0), (2, "", "en", "a", 0), (3, "same line here\nother", "en", None, 0),
    (4, "  SAME line here \nother\n", "en", None, 0), (5, "same line here", "de", "b", 0), (5, "same line here", "de", "b", 0),
    (6, "é" * 12 + "\n" + "É" * 12, "fr", "b", 0), (7, "é" * 12, None, "b", 0), (None, "same line here\nlast", "en", "c", 0),
    (8, " \t\r\n\x0b", "en", "c", 0), (9, "word " * 3000, "en", "c", 0), (10, "<|endoftext|>x \x85　y", "en", "c", 0),
    (11, " ".join(f"w{i}" for i in range(200)), "en", "d", 0), (12, "p q " + " ".join(f"w{i}" for i in range(30, 130)), "en", "d", 0),
    (13, "a b c d e f g h", "en", "d", 0), (14, "a b c d e f g h", "en", "d", 0), (-3, "x\\y [INST] z", "en", "e", 0),
]


@pytest.fixture(scope="module")
def hard(spark):
    rows = [(*r, "h", 1.5, "k") for r in HARD]
    return spark.createDataFrame(
        rows, "doc_id long, text string, lang string, source string, n_chars long, gw_x string, score double, count string"
    )


@pytest.fixture(scope="module")
def nothing(hard):
    return hard.where("1 = 0")


@pytest.fixture(scope="module")
def corpus(spark, medium):
    return spark.read.parquet(f"{medium}/documents.parquet")


@pytest.fixture(scope="module")
def texts(medium):
    t = pq.read_table(f"{medium}/documents.parquet", columns=["doc_id", "text"])
    return list(zip(t["doc_id"].to_pylist(), [x or "" for x in t["text"].to_pylist()], strict=True))


def plain(df):
    return [(r[0], r[1] or "") for r in df.select("doc_id", "text").collect()]


def key(i):
    return 2**63 - 1 if i is None else i


def lines_by_hand(rows):
    first = defaultdict(set)
    norm = lambda x: x.strip(WHITE).translate(LOWER)
    for i, t in rows:
        for x in t.split("\n"):
            if len(norm(x)) >= 10:
                first[norm(x)].add(key(i))
    out = []
    for i, t in rows:
        xs = t.split("\n")
        kept = [x for x in xs if len(first.get(norm(x), ())) < 2 or min(first[norm(x)]) == key(i)]
        out.append((i, len(xs), len(xs) - len(kept), sha("\n".join(kept))))
    return Counter(out)


def test_lines(hard, corpus, texts):
    assert Counter(map(tuple, line_dedup.line_report(hard).collect())) == lines_by_hand(plain(hard))
    assert Counter(map(tuple, line_dedup.line_report(corpus).collect())) == lines_by_hand(texts)


def test_lines_of_three_documents(hard):
    got = {r["doc_id"]: r["gw_n_dropped"] for r in line_dedup.dedup_lines(hard, min_docs=3).collect()}
    assert got[4] == got[5] == got[None] == 1 and got[3] == got[7] == 0


def test_line_dedup_keeps_columns(hard):
    assert line_dedup.dedup_lines(hard).columns == [*hard.columns, "gw_n_lines", "gw_n_dropped"]


def test_chats(spark, medium):
    rows = [
        (1, 1, "user", "b"), (1, 0, "assistant", None), (2, None, None, "\\e <s> \\"), (2, 0, "assistant", "a\n</s"), (2, 0, "assistant", "</s>"),
        (None, 3, "system [/INST]", "t [INST] "), (3, 0, "assistant", "x" * 100_000),
    ]
    df = spark.createDataFrame([(*r, 0) for r in rows], "conv_id long, turn long, role string, text string, formatted int")
    for frame in (df, spark.read.parquet(f"{medium}/conversations.parquet")):
        by = defaultdict(list)
        for r in frame.collect():
            by[r["conv_id"]].append(((r["turn"] is not None, r["turn"] or 0), r["role"] or "", r["text"] or ""))
        out = chat_format.format_chats(frame).collect()
        assert len(out) == len(by) and all(r["round_trip"] for r in out)
        for r in out:
            turns = [(a, b) for _, a, b in sorted(by[r["conv_id"]])]
            assert [tuple(t) for t in r["parsed"]] == turns
            assert sum(x["length"] for x in r["mask_runs"]) == len(r["formatted"])
            at, learnt = 0, ""
            for x in r["mask_runs"]:
                learnt += r["formatted"][at : at + x["length"]] if x["loss"] else ""
                at += x["length"]
            said = "".join(b for a, b in turns if a == "assistant")
            assert (re.sub(r"(?s)\\(.)", r"\1", learnt) if r["escape_level"] else learnt) == said == "".join(r["learnt"])
            assert sum(x["bytes"] for x in r["mask_runs"]) == len(r["formatted"].encode())
        report = {r["conv_id"]: r for r in chat_format.chat_report(frame, spark).collect()}
        assert report[-1]["n_turns"] == 2 and report[-1]["loss_chars"] == 21
        for conv, turns in by.items():
            said = "".join(b for _, a, b in sorted(turns) if a == "assistant")
            assert (report[conv]["n_turns"], report[conv]["loss_chars"], report[conv]["loss_sha256"]) == (len(turns), len(said), sha(said))
    assert chat_format.format_chats(df.where("1 = 0")).count() == 0


def groups_by_hand(rows):
    fp = {}
    for i, t in rows:
        w = WORD.findall(t.translate(LOWER))
        s = [" ".join(w[k : k + 3]) for k in range(max(1, len(w) - 2))] if w else []
        hs = [xxhash.xxh64_intdigest(x.encode(), 42) for x in s]
        fp[i, t] = sum((2 * sum(h >> b & 1 for h in hs) > len(hs)) << b for b in range(64))
    nodes = sorted(set(fp.values()))
    arr, root = np.array(nodes, np.uint64), {n: n for n in nodes}

    def find(n):
        while root[n] != n:
            n = root[n]
        return n

    for k, n in enumerate(nodes):
        for j in np.flatnonzero(np.bitwise_count(arr ^ np.uint64(n)) <= 2):
            a, b = find(n), find(nodes[j])
            root[max(a, b)] = min(a, b)
    least = defaultdict(lambda: 2**63 - 1)
    for (i, _), f in fp.items():
        least[find(f)] = min(least[find(f)], key(i))
    return Counter((i, f"{fp[i, t]:016x}", least[find(fp[i, t])]) for i, t in rows)


def test_simhash(spark, hard, nothing, corpus, texts):
    assert Counter(map(tuple, simhash_dedup.simhash_report(hard, spark).collect())) == groups_by_hand(plain(hard))
    assert Counter(map(tuple, simhash_dedup.simhash_report(corpus, spark).collect())) == groups_by_hand(texts)
    assert simhash_dedup.simhash_report(nothing, spark).count() == 0


@pytest.mark.parametrize("cell", [0, 3, 64])
def test_simhash_links_are_complete(spark, monkeypatch, cell):
    monkeypatch.setattr(simhash_dedup, "CELL", cell)
    rng = np.random.default_rng(1)
    base = [int(x) for x in rng.integers(0, 2**63, 40)]
    prints = set(base)
    for b in base:  # chains and clouds of flipped bits
        for _ in range(30):
            x = b
            for bit in rng.integers(0, 64, rng.integers(1, 5)):
                x ^= 1 << int(bit)
            prints.add(x - 2**64 if x >= 2**63 else x)
    from grainwise.llm.common import Scratch

    df, scratch = spark.createDataFrame([(x,) for x in prints], "gw_fp long"), Scratch(spark)
    got = {r[0]: r[1] for r in simhash_dedup.components(simhash_dedup.link_stars(df, scratch), scratch).collect()}
    nodes = sorted(prints)
    arr, root = np.array(nodes, np.int64), {n: n for n in nodes}

    def find(n):
        while root[n] != n:
            n = root[n]
        return n

    for n in nodes:
        for j in np.flatnonzero(np.bitwise_count((arr ^ np.int64(n)).view(np.uint64)) <= 2):
            a, b = find(n), find(nodes[j])
            root[max(a, b)] = min(a, b)
    assert {n: got.get(n, n) for n in nodes} == {n: find(n) for n in nodes}


def test_near_copies_leave_one(spark, hard):
    kept = near_copies.drop_near_copies(hard, spark)
    ids = [r["doc_id"] for r in kept.collect()]
    assert kept.columns == hard.columns and len(ids) == len(set(ids)) and 14 not in ids and 13 in ids and 1 in ids and not {2, 8} & set(ids)
    assert near_copies.drop_near_copies(hard.where("1 = 0"), spark).count() == 0


def repeats_by_hand(rows, w=50):
    words = [(i, WORD.findall(t)) for i, t in rows]
    first = {}
    for i, x in words:
        for k in range(len(x) - w + 1):
            g = tuple(x[k : k + w])
            first[g] = min(first.get(g, 2**63), key(i))
    out = []
    for i, x in words:
        gone = np.zeros(len(x), bool)
        for k in range(len(x) - w + 1):
            if first[tuple(x[k : k + w])] < key(i):
                gone[k : k + w] = True
        out.append((i, len(x), int(gone.sum()), sha(" ".join(a for a, g in zip(x, gone, strict=True) if not g))))
    return Counter(out)


def test_substrings(spark, hard, nothing, corpus, texts):
    assert Counter(map(tuple, substring_dedup.substring_report(hard, spark).collect())) == repeats_by_hand(plain(hard))
    assert Counter(map(tuple, substring_dedup.substring_report(corpus, spark).collect())) == repeats_by_hand(texts)
    assert substring_dedup.substring_report(nothing, spark).count() == 0


def test_substrings_under_one_id(spark):
    w = [f"w{k}" for k in range(300)]
    rows = [(1, " ".join(w[:120])), (None, " ".join(w[40:160])), (None, " ".join(w[150:260])), (9, " ".join(w[100:220])), (9, " ".join(w[150:250])), (9, "q")]
    df = spark.createDataFrame([(*r, "x") for r in rows], "doc_id long, text string, gw_h string")
    assert Counter(map(tuple, substring_dedup.substring_report(df, spark).collect())) == repeats_by_hand(rows)


def test_cover():
    p, d = substring_dedup.PERIOD, substring_dedup.COVER
    assert {(a - b) % p for a in d for b in d} == set(range(p))


def test_tokens(spark, hard, nothing, corpus, texts):
    from tokenizers import Tokenizer

    lib = Tokenizer.from_file(bpe.public_path())
    for df, rows in ((hard, plain(hard)), (corpus, texts)):
        want = Counter()
        for i, t in rows:
            ids = lib.encode(t, add_special_tokens=False).ids
            want[i, len(ids), sha(" ".join(map(str, ids))), sha(lib.decode(ids, skip_special_tokens=False))] += 1
        assert Counter(map(tuple, bpe.token_report(df, bpe.public_path()).collect())) == want
    out = {r["doc_id"]: r for r in bpe.encode_rows(hard, bpe.public_path()).collect()}
    assert out[13]["ids"] == lib.encode("a b c d e f g h", add_special_tokens=False).ids and out[1]["ids"] == []
    assert bpe.token_report(nothing, bpe.public_path()).count() == 0


def test_fingerprints(spark, hard, nothing, corpus, texts):
    for df, rows in ((hard, plain(hard)), (corpus, texts)):
        rows = sorted(rows, key=lambda r: (key(r[0]), r[1]))
        want = Counter()
        for k, (i, t) in enumerate(rows):
            nxt, n = rows[(k + 1) % len(rows)][1], len(t)
            want[i, n, sha(t[: n - n // 4] + nxt[: n // 4])] += 1
        got = fingerprints.fingerprint_report(df).collect()
        assert Counter((r["doc_id"], r["n_chars"], r["edited_sha256"]) for r in got) == want
        by = defaultdict(set)
        for (i, t), r in zip(rows, sorted(got, key=lambda r: key(r["doc_id"])), strict=True):
            if [x[0] for x in rows].count(i) == 1:
                by[t].add(r["fingerprint"])
        assert all(len(x) == 1 for x in by.values()) and len({min(x) for x in by.values()}) >= len(by) - 3
    long = [r for r in got if r["n_chars"] > 400]
    assert np.mean([r["near_edited"] > 0.6 for r in long]) > 0.95 and np.median([r["near_next"] for r in long]) < 0.15
    assert fingerprints.fingerprint_report(nothing).count() == 0


def paragraphs_by_hand(text):
    """Words with the white space behind them, put together until a line ends, a cut comes or there are enough."""
    first = re.match(r"[\x20\x09-\x0D]*", text)[0]
    out, now = [first] if first else [], []
    for part in re.findall(r"[^\x20\x09-\x0D]+[\x20\x09-\x0D]*", text):
        now.append(part)
        last = part.rstrip(WHITE)[-1]
        cut = last in "dnry" or unicodedata.category(last)[0] in "PN"
        if "\n" in part or (cut and len(now) >= fingerprints.LEAST) or len(now) == fingerprints.MOST:
            out.append("".join(now))
            now = []
    return out + ["".join(now)] * bool(now)


def vector_by_hand(text):
    """The number of paragraphs, 128 lanes of one bit of two hashes, two lanes of 32 bits of the second."""
    sums = [0] * 131
    for p in paragraphs_by_hand(text):
        one = xxhash.xxh64_intdigest(p.encode(), 42)
        two = xxhash.xxh64_intdigest(p.encode(), xxhash.xxh64_intdigest(b"wide", 42))
        for k, x in enumerate([1, *(h >> half + k & 1 for half in (0, 32) for h in (one, two) for k in range(32)), two & 2**32 - 1, two >> 32]):
            sums[k] += x
    return [x % 2**32 for x in sums]


def likeness_by_hand(a, b):
    if a == b:
        return 1.0
    x, y = [[2 * lane - v[0] for lane in v[1:129]] for v in (a, b)]
    mean = (sum(i * i for i in x) + sum(i * i for i in y)) / 2
    return min(1.0, max(0.0, sum(i * j for i, j in zip(x, y, strict=True)) / mean)) if mean else 0.0


def test_fingerprints_are_sums(hard, corpus, texts):
    as_text = lambda v: "".join(f"{x % 65536:04x}" for x in v[1:129]) + "".join(f"{v[k]:08x}" for k in (0, 129, 130))
    for df, rows in ((hard, plain(hard)), (corpus, texts[:])):
        rows = sorted(rows, key=lambda r: (key(r[0]), r[1]))
        want = defaultdict(list)
        for k, (i, t) in enumerate(rows):
            nxt, n = rows[(k + 1) % len(rows)][1], len(t)
            edit = t[: n - n // 4] + nxt[: n // 4]
            own, changed, other = vector_by_hand(t), vector_by_hand(edit), vector_by_hand(nxt)
            want[i, sha(edit)].append((as_text(own), as_text(changed), likeness_by_hand(own, changed), likeness_by_hand(own, other)))
        for r in fingerprints.fingerprint_report(df).collect():
            found = (r["fingerprint"], r["edited_fingerprint"], r["near_edited"], r["near_next"])
            some = want[r["doc_id"], r["edited_sha256"]]
            assert any(found[:2] == w[:2] and np.allclose(found[2:], w[2:]) for w in some), (r["doc_id"], found, some)


def test_paragraphs(spark):
    from pyspark.sql import functions as F

    texts = ["", " ", "\n\n a", "a", "a b \nc  \n\n", "one two three four five six seve eight nine ten eleve twelve", "x" * 300_000 + " y d e", "a\rb c d\x0be"]
    df = spark.createDataFrame([(t,) for t in texts], "text string")
    for t, got in df.select("text", fingerprints.paragraphs(F.col("text"))).collect():
        assert got == paragraphs_by_hand(t) and "".join(got) == t
    rng = np.random.default_rng(3)
    line = " ".join("".join(chr(97 + x) for x in rng.integers(0, 26, rng.integers(2, 9))) for _ in range(300))
    near = [(1, line), (2, "front " + line), (3, line.replace(" ", "\n", 150)), (4, "a b c d"), (5, "a b c\nd")]
    v = {r[0]: r[1] for r in fingerprints.fingerprints(spark.createDataFrame(near, "doc_id long, text string")).collect()}
    assert likeness_by_hand(v[1], v[2]) > 0.9 and likeness_by_hand(v[1], v[3]) < 0.9 and v[4] != v[5]


def test_fingerprint_is_a_multiset_sum(spark):
    from pyspark.sql import functions as F

    df = spark.createDataFrame([(1, "a b c\nd e\n"), (2, "d e\na b c\n"), (3, "d e\n"), (4, "a b c\n")], "doc_id long, text string")
    v = {r[0]: r[1] for r in fingerprints.fingerprints(df).collect()}
    assert v[1] == v[2] != v[3]
    row = spark.range(1).select(
        fingerprints.combine(F.lit(v[3]), F.lit(v[4])).alias("sum"), fingerprints.combine(F.lit(v[1]), F.lit(v[4]), -1).alias("less")
    ).first()
    assert row["sum"] == v[1] and row["less"] == v[3]


def npy_by_hand(pixels):
    """Version 1.0 of the format: magic, header length, a description padded to 64 bytes, samples."""
    told = "{'descr': '|u1', 'fortran_order': False, 'shape': (%d, %d, %d), }" % pixels.shape
    told += " " * (-(10 + len(told) + 1) % 64) + "\n"
    return b"\x93NUMPY\x01\x00" + len(told).to_bytes(2, "little") + told.encode() + pixels.tobytes()


def test_media_is_stored_and_described(spark, hard, texts):
    rows = plain(hard) + texts[:150]
    df = spark.createDataFrame(rows, "doc_id long, text string")
    want = Counter()
    for i, t in rows:
        raw = t.encode()
        full = raw.ljust(max(192, -(-len(raw) // 192) * 192), b" ")
        pixels = np.frombuffer(full, np.uint8).reshape(-1, 64, 3)
        stored = b"".join(npy_by_hand(pixels[k : k + 64]) for k in range(0, len(pixels), 64))
        fine = np.repeat(np.repeat(pixels.mean(axis=2), 8, 0), 9, 1).reshape(8, len(pixels), 9, 64).mean(axis=(1, 3))
        steps = np.rint(fine * 256)
        mark = np.packbits(steps[:, 1:] > steps[:, :-1]).tobytes().hex()
        want[i, len(raw), len(full), hashlib.sha256(full).hexdigest(), zlib.crc32(full[-16:]), len(stored), hashlib.sha256(stored).hexdigest(), mark] += 1
    got = Counter(tuple(r[:8]) for r in media.media_report(df).collect())
    assert sum((got & want).values()) >= len(rows) - 1  # a mean may lie on a border
    assert Counter(r[:7] for r in got.elements()) == Counter(r[:7] for r in want.elements())


def test_media(spark, hard, nothing):
    for r in media.media_report(hard).collect():
        assert r["payload_bytes"] % 192 == 0 and r["payload_bytes"] >= max(192, r["n_bytes"])
    want = Counter()
    for i, t in plain(hard):
        raw = t.encode()
        full = raw + b" " * (-len(raw) % 192 or (192 if not raw else 0))
        want[i, len(raw), len(full), hashlib.sha256(full).hexdigest(), zlib.crc32(full[-16:])] += 1
    assert Counter(tuple(r[:5]) for r in media.media_report(hard).collect()) == want
    assert media.media_report(nothing).count() == 0


def test_image_formats(spark):
    rng = np.random.default_rng(0)
    pixels = rng.integers(0, 256, (7, 5, 3), np.uint8)
    assert (media.decode(media.encode_ppm(pixels)) == pixels).all() and (media.decode(media.encode_bmp(pixels)) == pixels).all()
    assert media.decode(b"P1\n# note\n3 2\n1 0 1\n0 1 0\n").reshape(2, 3).tolist() == [[0, 255, 0], [255, 0, 255]]
    assert media.decode(b"P2 2 1 9 4 9").ravel().tolist() == [113, 255] and media.decode(b"P2 1 1 1000 500").ravel().tolist() == [32768]
    assert media.decode(b"P3 1 1 255 1 2 3").ravel().tolist() == [1, 2, 3]
    assert media.decode(b"P4 9 1\n" + bytes([0b10000000, 0b10000000])).ravel().tolist() == [0] + [255] * 7 + [0]
    assert media.decode(b"P5 2 1 65535\n" + bytes([1, 0, 0, 2])).ravel().tolist() == [256, 2]
    small = media.area_resize(pixels[:, :, 0].astype(float), 3, 2)
    fine = np.repeat(np.repeat(pixels[:, :, 0].astype(float), 6, 0), 4, 1)
    assert np.allclose(small, fine.reshape(3, 14, 2, 10).mean(axis=(1, 3)))
    masked = bytearray(media.encode_bmp(pixels[:1, :1]))
    masked[10:14], masked[14:18], masked[28:30], masked[30:34] = (70).to_bytes(4, "little"), (56).to_bytes(4, "little"), (32).to_bytes(2, "little"), (3).to_bytes(4, "little")
    masked = bytes(masked[:54]) + b"".join(m.to_bytes(4, "little") for m in (0xFF, 0xFF00, 0x3F0000, 0)) + bytes([1, 2, 63, 9])
    assert media.decode(masked).ravel().tolist() == [1, 2, 255]
    assert (media.read_tiles(media.stored_tiles(pixels, 3), 5) == pixels).all()
    faults = [
        None, b"", b"GIF", b"P2 1 1 70000 70000", b"P2 1 1 255 -5", b"P3 1 1 255 70000 1 1", b"P6 0 0 255\n", b"P5 2 2 255\nx", b"P2 1 1 9 10", b"P1 3 3\n1",
        b"P5 99999999999 1 255\n", b"P5 900000000 900000000 255\n", b"P4 9", b"P6 1 1 0\nxyz", b"BM", media.encode_bmp(pixels)[:60], b"P5 # no end", b"P5 -1 4 255 x",
    ]
    images = [(1, media.encode_bmp(pixels)), (2, media.encode_ppm(pixels)), *((k, x) for k, x in enumerate(faults, 3))]
    images = spark.createDataFrame([(k, x and bytearray(x), "more") for k, x in images], "media_id long, content binary, npy string")
    out = media.media_tiles(images, 8, 8, 5).collect()
    assert len([r for r in out if r["media_id"] < 3]) == 8 and len(out) == 8 + len(faults)
    assert all(r["error"] is not None and r["npy"] is None for r in out if r["media_id"] > 2)


def test_mix(spark, hard, nothing, corpus, texts):
    for df in (hard, corpus):
        rows = mixing.mix_report(df, spark).collect()
        again = mixing.mix_report(df, spark).collect()
        assert Counter(map(tuple, rows)) == Counter(map(tuple, again)) and len(rows) == df.count()
        source = Counter((r["doc_id"], r["source"], len(WORD.findall(r["text"] or ""))) for r in df.collect())
        names = {(i, n): s for i, s, n in source}
        size, taken, target = Counter(), Counter(), {}
        for r in rows:
            s = names[r["doc_id"], r["size"]]
            size[s] += r["size"]
            taken[s] += r["taken"]
            target[s] = r["target"]
            assert 0 <= r["taken"] <= 3 * r["size"]
        order = sorted(size, key=lambda s: (s is None, s or ""))
        want = mixing.target_sizes([size[s] for s in order], [(5, 2, 1)[k % 3] for k in range(len(order))])
        assert np.allclose([target[s] for s in order], want) and math.isclose(sum(want), sum(size.values()))
        if df is corpus:
            assert all(abs(taken[s] - target[s]) <= 0.02 * target[s] for s in order)
    assert mixing.mix_report(nothing, spark).count() == 0
    assert mixing.mix_documents(hard, spark).columns == hard.columns


def test_rates_are_nearest_in_entropy(spark):
    """Against a plain bisection of each source's multiplier, and against other rates with the same sums."""
    from grainwise.llm.common import Scratch

    rng = np.random.default_rng(8)
    rows = [(s, int(n), float(rng.random())) for s, many in (("a", 40), ("b", 25), (None, 60)) for n in rng.integers(1, 400, many)]
    sizes, scratch = spark.createDataFrame(rows, "gw_source string, gw_words long, gw_u double"), Scratch(spark)
    for r in mixing.balance(sizes, spark, scratch).plan.collect():
        n = np.array([x[1] for x in rows if x[0] == r["gw_name"]], float)
        rates = lambda t: np.minimum(3.0, np.exp(np.minimum(t * n, 5)))
        low, high = -5.0, 5.0
        for _ in range(200):
            mid = (low + high) / 2
            low, high = (mid, high) if rates(mid) @ n < r["gw_target"] else (low, mid)
        found = rates(r["gw_tilt"] / r["gw_scale"])
        assert np.allclose(found, rates(low), rtol=1e-6) and math.isclose(found @ n, r["gw_target"], rel_tol=1e-6)
        cost = lambda x: float(np.sum(x * np.log(x) - x + 1))
        for _ in range(50):
            step = rng.normal(size=len(n)) * (found < 3 - 1e-9)
            free = n * (found < 3 - 1e-9)
            step -= free * (step @ n) / max(free @ n, 1e-12)
            other = found + 1e-3 * step
            assert (other > 0).all() and cost(other) > cost(found) and math.isclose(other @ n, found @ n)


def test_repeated_rows_are_mixed_apart(spark):
    text = "word " * 100
    rows = [(None, text, "a")] * 10 + [(None, text, "b")] * 10 + [(7, text, "b")]
    df = spark.createDataFrame(rows, "doc_id long, text string, source string").repartition(3)
    taken, target = Counter(), {}
    for r in mixing.mix_report(df, spark).collect():
        taken[r["source_size"]] += r["taken"]
        target[r["source_size"]] = r["target"]
    assert len(taken) == 2 and all(abs(taken[s] - target[s]) <= 50 for s in taken), (taken, target)
    assert mixing.mix_documents(df, spark).count() * 100 == sum(taken.values())


def test_targets():
    assert mixing.target_sizes([10, 10, 80], [1, 1, 1]) == [30, 30, 40]
    assert mixing.target_sizes([0, 5], [5, 2]) == [0, 5] and mixing.target_sizes([], []) == []


def test_quality(spark, hard, nothing, medium, corpus):
    told = quality.describe(spark, medium)
    assert told["accuracy"] > 0.95, told
    labels = spark.createDataFrame([(13, 1, 0), (11, 0, 0), (12, None, 0), (None, 1, 1)], "doc_id long, quality int, toxic int")
    rows = quality.quality_report(hard, labels).collect()
    assert len(rows) == len(HARD) and all(0 <= r["score"] <= 1 for r in rows)
    for r in rows:
        assert r["held_out"] == (r["doc_id"] is not None and zlib.crc32(str(r["doc_id"]).encode()) % 5 == 0)
        assert r["predicted"] == (r["score"] >= 0.3)
    assert {r["score"] for r in quality.quality_report(hard, labels.where("1 = 0")).collect()} == {0.5}
    assert quality.quality_report(nothing, labels).count() == 0
    assert quality.keep_good(hard, labels).columns == hard.columns


def test_network_learns_and_is_calibrated():
    """Slopes against differences, a problem that needs the hidden layer, and probabilities that mean what they say."""
    rng = np.random.default_rng(4)
    x = rng.normal(size=(6000, 5))
    chance = 1 / (1 + np.exp(-3 * np.where(x[:, 0] * x[:, 1] > 0, 1.0, -1.0)))
    y = (rng.random(6000) < chance).astype(float)
    net = quality.fit(x[:4000], y[:4000])
    scores = net.scores(x[4000:])
    assert np.mean((scores > 0.5) == (chance[4000:] > 0.5)) > 0.93  # no line through the inputs does better than half
    for low, high in ((0.0, 0.3), (0.7, 1.0)):
        some = (scores >= low) & (scores < high)
        assert abs(scores[some].mean() - y[4000:][some].mean()) < 0.05
    w1, b1, w2, b2 = net.parts
    by_hand = [sum(math.tanh(sum((v - m) / s * w for v, m, s, w in zip(row, net.mean, net.spread, w1[:, k], strict=True)) + b1[k]) * w2[k] for k in range(len(w2))) + b2[0] for row in x[:20]]
    assert np.allclose(net.logits(x[:20]), by_hand)
    assert np.allclose(net.scores(x[:20]), [1 / (1 + math.exp(-v / net.heat)) for v in by_hand])


def test_quality_of_long_texts(spark):
    texts = [" ".join(f"w{chr(97 + i * i % 23)}{chr(97 + i % 7)}" for i in range(n)) for n in (quality.LONG + 7, quality.LONG - 3, 3, 0)]
    index, sums = quality.index_vectors()[:-1].astype(int), np.zeros((quality.BUCKETS, quality.WIDTH), int)
    rng = np.random.default_rng(1)
    vectors, weights = rng.normal(size=(quality.BUCKETS, 4)).astype(np.float32), rng.uniform(0.1, 1, quality.BUCKETS).astype(np.float32)
    found = quality.pooled([texts[2], texts[1], texts[0], texts[3], texts[0]], vectors, weights)
    for row, t in zip(found, [texts[2], texts[1], texts[0], texts[3], texts[0]], strict=True):
        b = quality.buckets(t)
        if b:
            means = [vectors[b].mean(axis=0, dtype=float), np.average(vectors[b].astype(float), axis=0, weights=weights[b])]
            assert np.allclose(row[:-1], np.concatenate(means), atol=1e-3)
        assert np.isclose(row[-1], np.log1p(len(b)))
    assert (found[2] == found[4]).all()
    for t in texts:
        b = np.array(quality.buckets(t), int)
        for d in (1, 2):
            np.add.at(sums, b[d:], index[b[:-d]])
            np.add.at(sums, b[:-d], index[b[d:]])
    docs = spark.createDataFrame([(t,) for t in texts], "text string")
    for row in quality.context_sums(docs).collect():
        assert list(row[2:]) == sums[row[0]].tolist()


def test_shards(spark, hard, nothing, corpus):
    for df in (hard, corpus):
        rows = sharding.shard_report(df, spark).collect()
        assert Counter(r["doc_id"] for r in rows) == Counter(r["doc_id"] for r in df.collect())
        slots = defaultdict(list)
        for r in rows:
            slots[r["shard"]].append(r["slot"])
        assert all(sorted(x) == list(range(len(x))) for x in slots.values())
        sizes = [len(slots[k]) for k in range(16)]
        assert max(sizes) - min(sizes) <= 1
    assert Counter(map(tuple, rows)) == Counter(map(tuple, sharding.shard_report(corpus, spark).collect()))
    assert sharding.shard_report(nothing, spark).count() == 0


def test_shuffle_is_uniform_and_spreads_repeated_rows(spark):
    rows = [(k, f"t{k}") for k in range(12_000)] + [(None, None)] * 3000
    df = spark.createDataFrame(rows, "doc_id long, text string")
    got = sharding.shard_report(df, spark).collect()
    slots = defaultdict(list)
    for r in got:
        slots[r["shard"]].append(r["slot"])
    assert all(sorted(x) == list(range(len(x))) for x in slots.values()) and {len(x) for x in slots.values()} <= {937, 938}
    table = np.zeros((16, 12))
    for r in got:
        if r["doc_id"] is not None:
            table[r["shard"], r["doc_id"] // 1000] += 1
    assert ((table - 62.5) ** 2 / 62.5).sum() < 290  # 165 degrees of freedom: beyond it once in many millions
    equal = Counter(r["shard"] for r in got if r["doc_id"] is None)
    assert sum((equal[k] - 187.5) ** 2 / 187.5 for k in range(16)) < 60
    pairs = np.array([(r["doc_id"], r["slot"]) for r in got if r["doc_id"] is not None])
    assert abs(np.corrcoef(pairs.T)[0, 1]) < 0.05


def test_matrix_margins_and_law():
    import random

    cells = sharding.communication_matrix({0: 50, 1: 7, 2: 0, 3: 101}, 4, 9)
    rows, columns = Counter(), Counter()
    for b, k, a, z in cells:
        rows[b] += z - a
        columns[k] += z - a
    assert rows == {0: 50, 1: 7, 3: 101} and max(columns.values()) - min(columns.values()) <= 1
    rng, drawn = random.Random(1), Counter()
    for _ in range(20000):
        drawn[sharding.hypergeometric(rng, 5, 7, 4)] += 1
    for k in range(5):
        exact = math.comb(5, k) * math.comb(7, 4 - k) / math.comb(12, 4)
        assert abs(drawn[k] / 20000 - exact) < 0.015


def test_empty_tables(nothing, spark):
    assert line_dedup.line_report(nothing).count() == 0


def test_names():
    assert sorted(re.match(r"op(\d+)_", n)[1] for n in queries.queries()) == sorted(map(str, range(1, 11)))


def test_intermediate_tables_need_a_shared_folder(spark):
    from types import SimpleNamespace

    from grainwise.llm import common

    def session(master, folder):
        return SimpleNamespace(conf=SimpleNamespace(get=lambda *_: folder), sparkContext=SimpleNamespace(master=master))

    for master in ("spark://far:7077", "yarn", "local-cluster[3,2,1024]"):
        with pytest.raises(ValueError):
            common.shared_dir(session(master, None))
        assert common.shared_dir(session(master, "s3a://bucket/x")) == "s3a://bucket/x"
    assert common.shared_dir(spark) == spark.conf.get("spark.checkpoint.dir")


def test_repeats_are_numbered(spark):
    from grainwise.llm import common

    df = spark.createDataFrame([(k % 7 if k < 60 else 100 + k, f"v{k % 2}") for k in range(90)], "gw_key long, v string").repartition(5)
    out = common.number_repeats(df, "gw_key", common.Scratch(spark))
    by = defaultdict(list)
    for r in out.collect():
        by[r["gw_key"]].append(r["gw_nth"])
    assert all(sorted(x) == list(range(len(x))) for x in by.values()) and sum(map(len, by.values())) == 90
    assert out.select("gw_key", "gw_nth").exceptAll(out.select("gw_key", "gw_nth")).count() == 0
    assert common.number_repeats(df.where("1 = 0"), "gw_key", common.Scratch(spark)).count() == 0
