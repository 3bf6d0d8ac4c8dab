"""Each stage of the pipeline, judged on what its predecessor handed on."""

from collections import Counter, defaultdict
from pathlib import Path

import corpus_pipeline
from grainwise.llm import bpe

from .test_brute_force import HARD, WORD, lines_by_hand, plain, sha
from .test_near_copies import kept_by_hand


def test_stages(spark, medium, tmp_path):
    assert [n for n, _ in corpus_pipeline.STAGES] == ["quality classifier", "line dedup", "SimHash near-dedup", "mixing sources", "BPE encoding"]
    docs = spark.read.parquet(f"{medium}/documents.parquet")
    columns, seen = docs.columns, {"start": docs}
    for name, stage in corpus_pipeline.STAGES:
        stage(spark, docs, medium).write.parquet(str(tmp_path / name.replace(" ", "_")))
        docs = seen[name] = spark.read.parquet(str(tmp_path / name.replace(" ", "_")))
        assert name == "BPE encoding" or docs.columns == columns
    ids = {name: [r["doc_id"] for r in df.select("doc_id").collect()] for name, df in seen.items()}
    labels = {r["doc_id"]: r["quality"] for r in spark.read.parquet(f"{medium}/labels.parquet").collect()}
    kept = set(ids["quality classifier"])
    good = [i for i in ids["start"] if labels.get(i) == 1]
    bad = [i for i in ids["start"] if labels.get(i) == 0]
    assert sum(i in kept for i in good) > 0.98 * len(good) and sum(i in kept for i in bad) < 0.2 * len(bad)
    lines = {(r[0], r[3]) for r in lines_by_hand(plain(seen["quality classifier"]))}
    assert {(i, sha(t)) for i, t in plain(seen["line dedup"])} == lines
    assert sorted(ids["SimHash near-dedup"]) == kept_by_hand(plain(seen["line dedup"]))
    source = {r["doc_id"]: (r["source"], len(WORD.findall(r["text"] or ""))) for r in seen["SimHash near-dedup"].collect()}
    size, taken = Counter(), Counter()
    for s, n in source.values():
        size[s] += n
    times = Counter(ids["mixing sources"])
    for i, n in times.items():
        taken[source[i][0]] += n * source[i][1]
    weights = dict(zip(sorted(size), [5, 2, 1] * 10, strict=False))
    total = sum(weights.values())
    assert max(times.values()) <= 3
    for s in size:
        assert abs(taken[s] - sum(size.values()) * weights[s] / total) < 0.03 * taken[s]
    coder, texts = bpe.tokenizer(Path(bpe.public_path()).read_bytes()), defaultdict(Counter)
    for i, t in plain(seen["mixing sources"]):
        texts[i][t] += 1
    for r in seen["BPE encoding"].collect():
        t = next(iter(texts[r["doc_id"]]))
        assert r["ids"] == coder.encode(t) and r["n_tokens"] == len(r["ids"]) and r["decoded_sha256"] == sha(coder.decode(r["ids"]))
    assert Counter(ids["BPE encoding"]) == times


def test_stages_on_hard_and_empty_tables(spark, tmp_path):
    """Null and repeated ids, repeated rows, empty and null texts, clashing columns; then no rows at all."""
    kinds = "doc_id long, text string, lang string, source string, n_chars long, gw_x string, score double, count string"
    rows = [(*r, "h", 1.5, "k") for r in [*HARD, *HARD[:3], (None, "a text of its own", "en", None, 3), (5, "under an id that is taken", "en", "b", 0)]]
    labels = spark.createDataFrame([(i, 1, 0) for i in range(-3, 15)], "doc_id long, quality int, toxic int")
    labels.write.parquet(str(tmp_path / "labels.parquet"))
    hard = spark.createDataFrame(rows, kinds)
    for at, docs in (("hard", hard), ("empty", hard.where("1 = 0"))):
        for name, stage in corpus_pipeline.STAGES[:-1]:
            place = str(tmp_path / at / name.replace(" ", "_"))
            stage(spark, docs, str(tmp_path)).write.parquet(place)
            docs = spark.read.parquet(place)
            assert docs.columns == hard.columns, name
            texts = {r["text"] for r in docs.collect()}
            if at == "hard":
                assert {"a text of its own", "under an id that is taken", "x\\y [INST] z"} <= texts, name
            else:
                assert not texts
            if name == "line dedup":
                assert all(r["n_chars"] == len(r["text"] or "") for r in docs.collect())
        out = corpus_pipeline.STAGES[-1][1](spark, docs, str(tmp_path))
        assert out.columns == ["doc_id", "n_tokens", "ids", "ids_sha256", "decoded_sha256"] and out.count() == docs.count()
