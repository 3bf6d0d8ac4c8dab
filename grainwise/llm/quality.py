"""A quality classifier: random-indexing word vectors, pooled, and a small numpy network."""

from __future__ import annotations

import re
import zlib
from collections.abc import Iterator
from dataclasses import dataclass, field

import numpy as np
import pyarrow as pa
from pyspark.sql import Column, DataFrame, SparkSession
from pyspark.sql import functions as F

#: Hashed words, numbers in a vector, labelled rows learnt from at most.
BUCKETS, WIDTH, SAMPLE = 8192, 32, 20_000
THRESHOLD = 0.3
_TOKENS = re.compile(r"[^\W\d_]+|\d+|[^\w\s]+|_+")
#: Tokens handled at a time: few enough for their vectors to stay in the processor's cache.
CHUNK = 5_000
#: Texts of more tokens are handled alone, in memory that their vectors do not add to.
LONG = 50_000
_places: dict[str, int] = {}


def place(token: str) -> int:
    """A token's bucket; all shouted words share one, all numbers another. Runs of signs count up to three."""
    if token.isalpha():
        key = "<upper>" if len(token) > 1 and token.isupper() else token.lower()
    else:
        key = "<number>" if token.isdigit() else token[:3]
    if len(_places) > 250_000:
        _places.clear()
    found = _places[token] = zlib.crc32(key.encode("utf-8")) % BUCKETS
    return found


def buckets(text: str) -> list[int]:
    known = _places.get
    return [b if (b := known(t)) is not None else place(t) for t in _TOKENS.findall(text)]


def index_vectors(seed: int = 5) -> np.ndarray:
    """Sparse random directions, one a bucket; a last row of zeros for places between documents."""
    rng = np.random.default_rng(seed)
    out = np.zeros((BUCKETS + 1, WIDTH), np.int8)
    for row in out[:-1]:
        row[rng.choice(WIDTH, 6, replace=False)] = [1, -1, 1, -1, 1, -1]
    return out


def _chunks(texts: list[str]) -> Iterator[tuple[np.ndarray, np.ndarray]]:
    """(bucket of each token, number of tokens of each text), about CHUNK tokens at a time; one text is never cut, one above LONG is alone."""
    flat: list[int] = []
    sizes: list[int] = []
    for text in texts:
        own = buckets(text)
        if len(own) > LONG:
            if sizes:
                yield np.array(flat, np.int32), np.array(sizes)
            yield np.array(own, np.int32), np.array([len(own)])
            flat, sizes = [], []
            continue
        flat += own
        sizes.append(len(own))
        if len(flat) >= CHUNK:
            yield np.array(flat, np.int32), np.array(sizes)
            flat, sizes = [], []
    if sizes:
        yield np.array(flat, np.int32), np.array(sizes)


def context_sums(docs: DataFrame, reach: int = 2) -> DataFrame:
    """(gw_bucket, gw_n, c0, c1, ...): over the whole corpus, the index vectors of each word's neighbours, summed.

    A task adds up its documents in one matrix of fixed size and hands out its
    rows; the rows are summed by bucket.
    """
    names = ["gw_bucket", "gw_n", *(f"c{k}" for k in range(WIDTH))]

    def run(batches: Iterator) -> Iterator:
        index = index_vectors()
        sums, seen = np.zeros((BUCKETS, WIDTH), np.int64), np.zeros(BUCKETS, np.int64)
        for batch in batches:
            for flat, sizes in _chunks(batch.column("gw_text").to_pylist()):
                # Gaps of ``reach`` empty places keep neighbours within their document.
                at = np.arange(len(flat)) + np.repeat(np.arange(1, len(sizes) + 1) * reach, sizes)
                line = np.full(len(flat) + (len(sizes) + 1) * reach, BUCKETS, np.int32)
                line[at] = flat
                seen += np.bincount(flat, minlength=BUCKETS)
                for cut in range(0, len(flat), LONG):
                    some, spots = flat[cut : cut + LONG], at[cut : cut + LONG]
                    near = np.zeros((len(some), WIDTH), np.int16)
                    for d in range(1, reach + 1):
                        near += index[line[spots - d]]
                        near += index[line[spots + d]]
                    order = np.argsort(some, kind="stable")
                    used, first = np.unique(some[order], return_index=True)
                    sums[used] += np.add.reduceat(near[order], first, axis=0, dtype=np.int64)
        used = np.flatnonzero(seen)
        arrays = [pa.array(used), pa.array(seen[used]), *(pa.array(sums[used, k]) for k in range(WIDTH))]
        yield pa.RecordBatch.from_arrays(arrays, names=names)

    parts = docs.select(F.coalesce(F.col("text"), F.lit("")).alias("gw_text")).mapInArrow(run, ", ".join(f"{n} long" for n in names))
    return parts.groupBy("gw_bucket").agg(*[F.sum(n).alias(n) for n in names[1:]])


def word_vectors(sums: DataFrame) -> tuple[np.ndarray, np.ndarray]:
    """(vectors, weights): at most BUCKETS rows come to the driver. Frequent words weigh less."""
    table, seen = np.zeros((BUCKETS, WIDTH)), np.zeros(BUCKETS)
    for row in sums.collect():
        seen[row[0]] = row[1]
        table[row[0]] = row[2:]
    mean = table.sum(axis=0) / max(seen.sum(), 1)
    table -= seen[:, None] * mean
    table /= np.maximum(np.linalg.norm(table, axis=1, keepdims=True), 1e-9)
    weights = 1e-3 / (1e-3 + seen / max(seen.sum(), 1))
    both = np.concatenate([table, index_vectors()[:-1] / np.sqrt(6)], axis=1)
    return both.astype(np.float32), weights.astype(np.float32)


def pooled(texts: list[str], vectors: np.ndarray, weights: np.ndarray) -> np.ndarray:
    """One row a text: the weighted and the plain mean of its words' vectors, and the log of their number."""
    out = []
    for flat, sizes in _chunks(texts):
        many = np.zeros((len(sizes), 2 * vectors.shape[1] + 1), np.float32)
        full, half = np.flatnonzero(sizes), vectors.shape[1]
        if len(sizes) == 1 and len(flat) > LONG:
            counts = np.bincount(flat, minlength=BUCKETS).astype(np.float64)
            many[0, :half] = counts @ vectors / len(flat)
            many[0, half:-1] = (counts * weights) @ vectors / (counts @ weights)
        elif len(full):
            first = np.concatenate([[0], np.cumsum(sizes)])[full]
            each, w = vectors[flat], weights[flat]
            many[full, :half] = np.add.reduceat(each, first, axis=0) / sizes[full, None]
            many[full, half:-1] = np.add.reduceat(each * w[:, None], first, axis=0) / np.add.reduceat(w, first)[:, None]
        many[:, -1] = np.log1p(sizes)
        out.append(many)
    return np.concatenate(out) if out else np.zeros((0, 2 * vectors.shape[1] + 1), np.float32)


@dataclass
class Network:
    """Inputs, one hidden layer, one logit; a temperature makes probabilities of logits."""

    mean: np.ndarray
    spread: np.ndarray
    parts: list[np.ndarray] = field(default_factory=list)
    heat: float = 1.0

    def logits(self, x: np.ndarray) -> np.ndarray:
        if not self.parts:
            return np.zeros(len(x))
        w1, b1, w2, b2 = self.parts
        return np.tanh((x - self.mean) / self.spread @ w1 + b1) @ w2 + b2[0]

    def scores(self, x: np.ndarray) -> np.ndarray:
        return 1 / (1 + np.exp(-np.clip(self.logits(x) / self.heat, -40, 40)))


def fit(x: np.ndarray, y: np.ndarray, hidden: int = 24, epochs: int = 60, decay: float = 1e-3, seed: int = 3) -> Network:
    """Adam on six sevenths of the rows; the temperature from the rest, by likelihood."""
    x, y = x.astype(np.float64), y.astype(np.float64)
    net = Network(x.mean(axis=0) if len(x) else np.zeros(x.shape[1]), x.std(axis=0) + 1e-6 if len(x) else np.ones(x.shape[1]))
    if len(x) < 2:
        return net
    rng = np.random.default_rng(seed)
    order = rng.permutation(len(x))
    rest, own = order[: len(x) // 7], order[len(x) // 7 :]
    net.parts = [rng.normal(0, x.shape[1] ** -0.5, (x.shape[1], hidden)), np.zeros(hidden), np.zeros(hidden), np.zeros(1)]
    z = (x - net.mean) / net.spread
    slow, fast, t = [np.zeros_like(p) for p in net.parts], [np.zeros_like(p) for p in net.parts], 0
    for epoch in range(epochs):
        rate = 3e-3 * 0.5 * (1 + np.cos(np.pi * epoch / epochs))
        for rows in np.array_split(rng.permutation(own), max(1, len(own) // 128)):
            w1, b1, w2, b2 = net.parts
            h = np.tanh(z[rows] @ w1 + b1)
            gap = (1 / (1 + np.exp(-np.clip(h @ w2 + b2[0], -40, 40))) - y[rows]) / len(rows)
            back = np.outer(gap, w2) * (1 - h * h)
            slopes = [z[rows].T @ back + decay * w1, back.sum(axis=0), h.T @ gap + decay * w2, np.array([gap.sum()])]
            t += 1
            for k, g in enumerate(slopes):
                slow[k] = 0.9 * slow[k] + 0.1 * g
                fast[k] = 0.999 * fast[k] + 0.001 * g * g
                net.parts[k] = net.parts[k] - rate * slow[k] / (1 - 0.9**t) / (np.sqrt(fast[k] / (1 - 0.999**t)) + 1e-8)
    held = net.logits(x[rest]) if len(rest) else np.zeros(0)
    if len(held):
        cost = lambda heat: np.mean(np.logaddexp(0, -(2 * y[rest] - 1) * held / heat))
        net.heat = float(min(np.geomspace(0.25, 8, 61), key=cost))
    return net


def held_out(doc_id: Column) -> Column:
    return F.coalesce(F.crc32(doc_id.cast("long").cast("string").cast("binary")) % 5 == 0, F.lit(False))


@dataclass
class Model:
    vectors: np.ndarray
    weights: np.ndarray
    net: Network


def learn(docs: DataFrame, labels: DataFrame, sample: int = SAMPLE) -> Model:
    """Word vectors from every document; the network from at most ``sample`` labelled rows that aren't held out.

    The sample is the rows with the smallest hashes of the id. Rows whose label
    or id is null teach nothing; without any labelled row all scores are 0.5.
    """
    vectors, weights = word_vectors(context_sums(docs))
    taught = labels.select(F.col("doc_id").cast("long").alias("gw_lid"), F.col("quality").cast("int").alias("gw_y"))
    taught = taught.where(F.col("gw_y").isNotNull() & F.col("gw_lid").isNotNull() & ~held_out(F.col("gw_lid")))
    taught = taught.orderBy(F.xxhash64("gw_lid"), "gw_lid", "gw_y").limit(sample)

    def run(batches: Iterator) -> Iterator:
        for batch in batches:
            x = pooled(batch.column("gw_text").to_pylist(), vectors, weights)
            yield pa.RecordBatch.from_arrays(
                [batch.column("gw_lid"), batch.column("gw_y"), pa.array(list(x), pa.list_(pa.float32()))], names=["gw_lid", "gw_y", "gw_x"]
            )

    found = docs.select(F.col("doc_id").cast("long").alias("gw_id"), F.coalesce("text", F.lit("")).alias("gw_text"))
    found = found.join(F.broadcast(taught), F.col("gw_id") == F.col("gw_lid")).select("gw_lid", "gw_y", "gw_text")
    rows = sorted(found.mapInArrow(run, "gw_lid long, gw_y int, gw_x array<float>").collect())
    x = np.array([r[2] for r in rows], np.float64).reshape(len(rows), 2 * vectors.shape[1] + 1)
    return Model(vectors, weights, fit(x, np.array([r[1] for r in rows], np.float64)))


def score_documents(docs: DataFrame, model: Model) -> DataFrame:
    """``docs`` with gw_score; null texts count as empty."""
    vectors, weights, net = model.vectors, model.weights, model.net
    schema = docs.select("*", F.lit(0.0).alias("gw_score")).schema

    def run(batches: Iterator) -> Iterator:
        for batch in (whole.slice(at, 1000) for whole in batches for at in range(0, whole.num_rows, 1000)):
            texts = [t or "" for t in batch.column("text").to_pylist()]
            scores = net.scores(pooled(texts, vectors, weights).astype(np.float64))
            yield pa.RecordBatch.from_arrays([*batch.columns, pa.array(scores, pa.float64())], names=[*batch.schema.names, "gw_score"])

    return docs.mapInArrow(run, schema)


def quality_report(docs: DataFrame, labels: DataFrame) -> DataFrame:
    """(doc_id, held_out, score, predicted), one row a row.

    A null text scores like an empty one; a null id is not held out, and
    teaches nothing; rows of one id each get their own score; without labels
    all scores are 0.5; an empty table gives no rows; columns but doc_id and
    text are not read.
    """
    docs = docs.select(F.col("doc_id").cast("long").alias("doc_id"), "text")
    model = learn(docs, labels)
    vectors, weights, net = model.vectors, model.weights, model.net

    def run(batches: Iterator) -> Iterator:
        for batch in batches:
            scores = net.scores(pooled(batch.column("text").to_pylist(), vectors, weights).astype(np.float64))
            yield pa.RecordBatch.from_arrays([batch.column("doc_id"), pa.array(scores, pa.float64())], names=["doc_id", "score"])

    scored = docs.select("doc_id", F.coalesce("text", F.lit("")).alias("text")).mapInArrow(run, "doc_id long, score double")
    return scored.select(
        "doc_id",
        held_out(F.col("doc_id")).alias("held_out"),
        "score",
        F.when(F.col("score") >= THRESHOLD, 1).otherwise(0).cast("int").alias("predicted"),
    )


def keep_good(docs: DataFrame, labels: DataFrame, threshold: float = THRESHOLD) -> DataFrame:
    """``docs`` whose score reaches ``threshold``, all columns handed on; nulls and repeats as in ``quality_report``."""
    model = learn(docs, labels)
    return score_documents(docs, model).where(F.col("gw_score") >= threshold).select(*docs.columns)


def describe(spark: SparkSession, sf_dir: str) -> dict[str, float]:
    """Accuracy and log loss on held-out labelled rows."""
    docs, labels = (spark.read.parquet(f"{sf_dir}/{n}.parquet") for n in ("documents", "labels"))
    both = quality_report(docs, labels).join(labels.select("doc_id", "quality"), "doc_id").where("held_out AND quality IS NOT NULL")
    rows = both.select("score", "quality").collect()
    s, y = np.array([r[0] for r in rows]), np.array([r[1] for r in rows])
    loss = -np.mean(np.log(np.clip(np.where(y == 1, s, 1 - s), 1e-12, 1)))
    return {"rows": len(y), "accuracy": float(np.mean((s >= THRESHOLD) == y)), "log_loss": float(loss)}
