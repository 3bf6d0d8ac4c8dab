"""The near-dedup stage against brute force over all pairs."""

import re
from collections import defaultdict
from itertools import combinations

import pytest

import corpus_pipeline
from grainwise.llm import near_copies
from grainwise.llm.common import Scratch

WORD = re.compile(r"[^\x20\x09-\x0D]+")
LOWER = str.maketrans("ABCDEFGHIJKLMNOPQRSTUVWXYZ", "abcdefghijklmnopqrstuvwxyz")


def runs(text):
    w = WORD.findall((text or "").translate(LOWER))
    return frozenset(tuple(w[k : k + 5]) for k in range(max(1, len(w) - 4)))


def kept_by_hand(rows):
    """Smallest ids of the components of all pairs with 0.8 or more; pairs without a shared run can't be."""
    sets = {i: runs(t) for i, t in rows}
    root, at = {i: i for i in sets}, defaultdict(list)

    def find(n):
        while root[n] != n:
            n = root[n]
        return n

    for i, s in sets.items():
        for r in s:
            at[r].append(i)
    for a, b in {p for ids in at.values() for p in combinations(sorted(ids), 2)}:
        both = len(sets[a] & sets[b])
        if 5 * both >= 4 * (len(sets[a]) + len(sets[b]) - both):
            a, b = find(a), find(b)
            root[max(a, b)] = min(a, b)
    return sorted({find(i) for i in sets})


def test_stage_drops_what_is_alike(spark, medium):
    docs = spark.read.parquet(f"{medium}/documents.parquet")
    want = kept_by_hand([(r["doc_id"], r["text"]) for r in docs.collect()])
    stages = dict(corpus_pipeline.STAGES)
    got = stages["SimHash near-dedup"](spark, docs, medium)
    assert sorted(r["doc_id"] for r in got.collect()) == want and got.columns == docs.columns


def test_grid_proposes_close_fingerprints(spark):
    w = [f"w{i}" for i in range(3000)]
    texts = [" ".join(w), " ".join(w[:-1]), " ".join(w[1:]), " ".join(reversed(w))]
    docs, scratch = spark.createDataFrame(list(enumerate(texts)), "doc_id long, text string"), Scratch(spark)
    marks = scratch.keep(near_copies.mark_documents(docs, near_copies.common_runs(docs)), "marks")
    by = {r["gw_id"]: r for r in marks.collect()}
    near = lambda a, b: bin((by[a]["gw_fp"] ^ by[b]["gw_fp"]) & (2**64 - 1)).count("1") <= 2
    found = {frozenset((r["gw_node"], r["gw_pnode"])) for r in near_copies.grid_pairs(marks, scratch).collect()}
    assert near(0, 1) and near(0, 2) and not near(0, 3)
    linked = set().union(*found)
    assert {by[k]["gw_node"] for k in range(3)} <= linked and by[3]["gw_node"] not in linked


def test_print_of_a_set():
    rng = near_copies.np.random.default_rng(2)
    hashes = rng.integers(0, 2**64, 70_001, dtype=near_copies.np.uint64)
    for some in (hashes[:1], hashes[:2], hashes):
        bits = [sum(int(h) >> b & 1 for h in some) for b in range(64)]
        assert near_copies.print_of(some) == sum((2 * n > len(some)) << b for b, n in enumerate(bits))


def hard_rows():
    """Pairs at the border, chains, empty and short texts, runs that are common to a sample, cells of many members."""
    w, v = [f"w{i}" for i in range(400)], [f"v{i}" for i in range(120)]
    rows = [
        (10, " ".join(w[:94])), (11, " ".join(w[:90] + ["x"])), (12, " ".join(w[:76])), (13, " ".join(w[:75])),
        (20, " ".join(w[200:310])), (21, " ".join(w[210:320])), (22, " ".join(w[220:330])), (23, " ".join(w[230:340])),
        (30, ""), (31, None), (32, "a B c"), (33, "A b  c\n"), (34, "a b d"), *((k, f"u{k} " + " ".join(w[100:104])) for k in range(40, 60)),
    ]
    shared = [f"s{i}" for i in range(60)]
    rows += [(100 + k, " ".join([f"d{k // 3}x{i}" for i in range(40)] + shared + [f"e{k}"])) for k in range(45)]
    rows += [(200 + k, " ".join(v[k % 4 * 2 : 100 + k % 7] + [f"x{k % 5}"])) for k in range(30)]
    return rows + [(240 + k, " ".join(v[:50] + [f"y{k}z{i}" for i in range(30)])) for k in range(6)]


@pytest.mark.parametrize(("sample", "cell", "pivots"), [(8, 32, 64), (1, 4, 2)])
def test_hard_rows(spark, monkeypatch, sample, cell, pivots):
    for name, value in (("SAMPLE", sample), ("CELL", cell), ("PIVOTS", pivots)):
        monkeypatch.setattr(near_copies, name, value)
    rows = hard_rows()
    df = spark.createDataFrame(rows, "doc_id long, text string")
    got = sorted(r[0] for r in near_copies.drop_near_copies(df, spark).collect())
    assert got == kept_by_hand(rows) and [i for i in got if 100 <= i < 145] == list(range(100, 145, 3))


def test_rows_under_one_id_keep_their_texts(spark):
    rows = [(1, "a b c d e"), (5, "a b c d e"), (5, "one text of its own"), (5, "and one more of it"), (None, "x y"), (None, "z"), (None, "z")]
    df = spark.createDataFrame([(i, t, "s", 1.0) for i, t in rows], "doc_id long, text string, source string, gw_node double")
    got = sorted((r[1], r[0]) for r in near_copies.drop_near_copies(df, spark).collect())
    assert got == [("a b c d e", 1), ("and one more of it", 5), ("one text of its own", 5), ("x y", None), ("z", None)]


def test_run_hands_on_what_it_wrote(spark, small, monkeypatch):
    def stage(name):
        def run(spark, docs, sf_dir):
            seen.append((name, docs.inputFiles()))
            return docs

        return name, run

    seen = []
    monkeypatch.setattr(corpus_pipeline, "STAGES", [stage("first"), stage("second"), stage("third")])
    out = corpus_pipeline.run(spark, small)
    given, *later = [files for _, files in seen]
    assert all("documents.parquet" in f for f in given) and len(later) == 2
    for files, k in zip([*later, out.inputFiles()], range(3), strict=True):
        assert files and all(f"/stage{k}/" in f and "grainwise-" in f for f in files)
    assert out.count() == spark.read.parquet(f"{small}/documents.parquet").count()


def test_sketches_turn_no_alike_pair_away():
    """Lanes differ in at most what the sets differ in, so pairs just alike pass; unlike ones of usual length don't."""
    np, rng = near_copies.np, np_rng(5)

    def allowed(a, b):
        one, two = near_copies.sketch_of(a), near_copies.sketch_of(b)
        bits = sum(int(x).bit_count() for x in (one ^ two).view(np.uint64))
        assert bits <= len(np.setxor1d(a, b))
        return bits * 9 <= len(a) + len(b)

    for n in (1, 5, 90, 300, 900, 4500):
        for _ in range(20):
            pool = np.unique(rng.integers(0, 2**64, 2 * n + 10, dtype=np.uint64))
            gone = n // 9
            assert allowed(np.sort(pool[:n]), np.sort(pool[gone : n + gone]))  # J = 8/10 at least
            if 90 <= n <= 300:
                assert not allowed(np.sort(pool[:n]), np.sort(pool[n // 2 : n + n // 2]))


def np_rng(seed):
    return near_copies.np.random.default_rng(seed)
