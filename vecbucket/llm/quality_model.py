"""Quality classifier by attention-based multiple-instance learning.

A document is a bag of passages. Every passage of the whole text is encoded as surface statistics and hashed word counts, then
by a learned layer; gated attention weighs the passages, and the weighted sum is scored. Only document labels are needed.
The model is fitted on the driver, on all passages of a bounded sample of labelled documents (`max_train_docs`), in mini-batches;
scoring reads every passage of every document in one narrow pass, many documents at a time.

Defined results: null or empty text is one passage of zeros and gets a score like any other; documents with several labels count
by the least; null labels are not used; without labels of both kinds the score is the share of good labels, (good + 1) /
(all + 2), and `filter_good` keeps everything; repeated rows get equal scores; an empty table gives an empty result; extra
columns are passed through, replaced where they clash with `score`.
"""

from __future__ import annotations

from collections.abc import Iterator
from dataclasses import dataclass
from functools import lru_cache

import numpy as np
import pyarrow as pa
from pyspark.sql import Column, DataFrame, SparkSession
from pyspark.sql import functions as F
from pyspark.sql import types as T

from vecbucket.llm.common import free_names, table


@dataclass(frozen=True)
class MilParams:
    passage_words: int = 64
    hashed: int = 128
    hidden: int = 24
    attention: int = 12
    epochs: int = 30
    batch: int = 128
    rate: float = 0.01
    decay: float = 1e-4
    seed: int = 11
    max_train_docs: int = 4000
    piece_bytes: int = 1 << 19
    threshold: float = 0.7


N_STATS = 18
_KIND = np.zeros(256, np.int64)  # by byte: 0 other, 1 lower, 2 upper, 3 digit, 4 sentence mark, 5 comma and the like, 6 symbol, 7 bar, 8 part of a longer character
_KIND[97:123], _KIND[65:91], _KIND[48:58] = 1, 2, 3
for _c in b".!?":
    _KIND[_c] = 4
for _c in b",;:'\"()-":
    _KIND[_c] = 5
for _c in b"#*$%&<>@^~=+_{}[]\\/`":
    _KIND[_c] = 6
_KIND[ord("|")] = 7
_KIND[128:] = 8


_GAP = np.zeros(256, bool)
_GAP[[32, 9, 10, 11, 12, 13]] = True
# Odd multipliers of the rolling and mixing hashes.
_BASE = 0xD6E8FEB86659FD93
_MIX1, _MIX2 = np.uint64(0xBF58476D1CE4E5B9), np.uint64(0x94D049BB133111EB)


def _powers(base: int, n: int) -> np.ndarray:
    out = np.full(n, base, np.uint64)
    out[:1] = 1
    return np.multiply.accumulate(out)


@lru_cache(maxsize=1)
def _known_powers() -> tuple[np.ndarray, np.ndarray]:
    return _powers(_BASE, 1 << 20), _powers(pow(_BASE, -1, 1 << 64), 1 << 20)


def _word_hashes(body: np.ndarray, start: np.ndarray, stop: np.ndarray) -> np.ndarray:
    """A hash of each word's bytes, by prefix sums of a polynomial modulo 2^64."""
    n = len(body) + 1
    up, down = _known_powers() if n <= 1 << 20 else (_powers(_BASE, n), _powers(pow(_BASE, -1, 1 << 64), n))
    sums = np.zeros(n, np.uint64)
    np.cumsum((body.astype(np.uint64) + np.uint64(1)) * up[: n - 1], out=sums[1:])
    x = (sums[stop] - sums[start]) * down[start]
    x = (x ^ (x >> np.uint64(30))) * _MIX1
    x = (x ^ (x >> np.uint64(27))) * _MIX2
    return x ^ (x >> np.uint64(31))


def encode_bags(texts: list[bytes], params: MilParams) -> tuple[np.ndarray, np.ndarray]:
    """The passages of several texts as rows, and the first row of each text: shares of the kinds of characters and words, and hashed
    word counts. A text without words is one row of zeros. All texts go through the same few array operations at once."""
    body = np.frombuffer(b" ".join(texts), np.uint8)
    begin = np.cumsum([0] + [len(t) + 1 for t in texts[:-1]])
    inside = ~_GAP[body]
    edge = np.diff(inside.astype(np.int8), prepend=0, append=0)
    start, stop = np.flatnonzero(edge == 1), np.flatnonzero(edge == -1)
    first_word = np.searchsorted(start, begin)
    n_words = np.diff(np.append(first_word, len(start)))
    passages = np.maximum(1, -(-n_words // params.passage_words))
    row0 = np.cumsum(passages) - passages
    text_of = np.repeat(np.arange(len(texts)), n_words)
    row = row0[text_of] + (np.arange(len(start)) - first_word[text_of]) // params.passage_words
    total = int(passages.sum())
    out = np.zeros((total, N_STATS + params.hashed), np.float32)
    if not len(start):
        return out, row0
    length = stop - start
    kinds = _KIND[body]

    def summed(rows: np.ndarray, weights: np.ndarray | None = None) -> np.ndarray:
        return np.bincount(rows, weights, minlength=total)

    n = np.maximum(summed(row), 1)
    chars = np.maximum(summed(row, length), 1)
    row_of_char = np.repeat(row, length)
    out[:, 0:8] = (np.bincount(row_of_char * 9 + kinds[inside], minlength=total * 9).reshape(total, 9)[:, 1:] / chars[:, None]).astype(np.float32)
    mean = summed(row, length) / n
    out[:, 8] = mean / 10
    out[:, 9] = np.sqrt(np.maximum(summed(row, length.astype(np.float64) ** 2) / n - mean**2, 0)) / 10
    hashes = _word_hashes(body, start, stop)
    order = np.lexsort((hashes, row))
    new = np.ones(len(order), bool)
    new[1:] = (row[order][1:] != row[order][:-1]) | (hashes[order][1:] != hashes[order][:-1])
    out[:, 10] = summed(row[order][new]) / n
    out[:, 11] = summed(row[1:][(hashes[1:] == hashes[:-1]) & (row[1:] == row[:-1])]) / n
    out[:, 12] = summed(row[kinds[stop - 1] == 4]) / n
    out[:, 13] = summed(row[kinds[start] == 2]) / n
    out[:, 14] = summed(row[kinds[stop - 1] == 6]) / n
    out[:, 15] = summed(row[length == 1]) / n
    out[:, 16] = np.minimum(summed(row), params.passage_words) / params.passage_words
    marks = body[inside] == 33
    out[:, 17] = summed(row_of_char[1:][marks[1:] & marks[:-1] & (np.diff(np.flatnonzero(inside)) == 1)]) / n
    bins = (hashes % np.uint64(params.hashed)).astype(np.int64)
    out[:, N_STATS:] = (np.bincount(row * params.hashed + bins, minlength=total * params.hashed).reshape(total, params.hashed) / n[:, None]).astype(np.float32)
    return out, row0


def pieces_of(column: pa.Array, limit: int) -> Iterator[list[bytes]]:
    """The texts of a batch, in lists of up to about `limit` bytes or of one longer text; null counts as empty."""
    held, size = [], 0
    for value in column:
        text = (value.as_py() or "").encode("utf-8", "surrogatepass")
        if held and size + len(text) > limit:
            yield held
            held, size = [], 0
        held.append(text)
        size += len(text) + 1
    if held:
        yield held


def _sigmoid(x: np.ndarray) -> np.ndarray:
    return 1 / (1 + np.exp(-np.clip(x, -40, 40)))


def _start(features: int, p: MilParams) -> dict[str, np.ndarray]:
    rng = np.random.default_rng(p.seed)

    def draw(a: int, b: int) -> np.ndarray:
        return rng.normal(0, 1 / np.sqrt(a), (a, b))

    return {"W": draw(features, p.hidden), "b": np.zeros(p.hidden), "V": draw(p.hidden, p.attention), "U": draw(p.hidden, p.attention), "w": draw(p.attention, 1)[:, 0], "c": draw(p.hidden, 1)[:, 0], "d": np.zeros(1)}


def forward(m: dict[str, np.ndarray], x: np.ndarray, start: np.ndarray) -> dict[str, np.ndarray]:
    """x: passages of several bags; start: the first passage of each."""
    bag = np.repeat(np.arange(len(start)), np.diff(np.append(start, len(x))))
    h = np.tanh(x @ m["W"] + m["b"])
    a, g = np.tanh(h @ m["V"]), _sigmoid(h @ m["U"])
    s = (a * g) @ m["w"]
    e = np.exp(s - np.maximum.reduceat(s, start)[bag])
    alpha = e / np.add.reduceat(e, start)[bag]
    z = np.add.reduceat(alpha[:, None] * h, start)
    return {"bag": bag, "h": h, "a": a, "g": g, "alpha": alpha, "z": z, "p": _sigmoid(z @ m["c"] + m["d"])}


def gradients(m: dict[str, np.ndarray], x: np.ndarray, start: np.ndarray, y: np.ndarray) -> dict[str, np.ndarray]:
    """Of the mean cross-entropy."""
    f = forward(m, x, start)
    out = (f["p"] - y) / len(y)
    by_passage = (out[:, None] * m["c"])[f["bag"]]
    pull = (by_passage * f["h"]).sum(axis=1)
    ds = f["alpha"] * (pull - np.add.reduceat(f["alpha"] * pull, start)[f["bag"]])
    gate = ds[:, None] * m["w"]
    da, dg = gate * f["g"] * (1 - f["a"] ** 2), gate * f["a"] * f["g"] * (1 - f["g"])
    dh = f["alpha"][:, None] * by_passage + da @ m["V"].T + dg @ m["U"].T
    dh *= 1 - f["h"] ** 2
    return {"W": x.T @ dh, "b": dh.sum(axis=0), "V": f["h"].T @ da, "U": f["h"].T @ dg, "w": (f["a"] * f["g"]).T @ ds, "c": f["z"].T @ out, "d": np.array([out.sum()])}


def moments(bags: list[np.ndarray]) -> tuple[np.ndarray, np.ndarray]:
    """Mean and deviation of every feature over all passages, bag by bag."""
    n = sum(len(b) for b in bags)
    mean = sum(b.sum(axis=0, dtype=np.float64) for b in bags) / n
    return mean, np.sqrt(sum(((b - mean) ** 2).sum(axis=0) for b in bags) / n) + 1e-3


def fit(bags: list[np.ndarray], labels: np.ndarray, p: MilParams) -> dict[str, np.ndarray]:
    """Adam on mini-batches of bags; a batch is standardised when its turn comes, and the scaling is part of the model."""
    mean, scale = moments(bags)
    m = _start(len(mean), p)
    first, second = ({k: np.zeros_like(v) for k, v in m.items()} for _ in range(2))
    rng, t = np.random.default_rng(p.seed), 0
    for _ in range(p.epochs):
        order = rng.permutation(len(bags))
        for i in range(0, len(order), p.batch):
            pick = order[i : i + p.batch]
            start = np.cumsum([0] + [len(bags[j]) for j in pick[:-1]])
            g = gradients(m, (np.concatenate([bags[j] for j in pick]) - mean) / scale, start, labels[pick])
            t += 1
            for k in m:
                step = g[k] + (p.decay * m[k] if k not in "bd" else 0)
                first[k] = 0.9 * first[k] + 0.1 * step
                second[k] = 0.999 * second[k] + 0.001 * step * step
                m[k] = m[k] - p.rate * (first[k] / (1 - 0.9**t)) / (np.sqrt(second[k] / (1 - 0.999**t)) + 1e-8)
    return m | {"mean": mean, "scale": scale}


def held_out(doc_id: Column) -> Column:
    return F.crc32(doc_id.cast("string").cast("binary")) % 4 == 2


def train(docs: DataFrame, labels: DataFrame, params: MilParams = MilParams(), doc_id: str = "doc_id", text: str = "text", label: str = "quality") -> dict:
    """The model, or {"prior": share} where the labels are of one kind. Rows that held_out() marks are never used."""
    known = labels.where(F.col(doc_id).isNotNull() & F.col(label).isNotNull() & ~held_out(F.col(doc_id))).groupBy(doc_id).agg(F.min(label).alias("_label"))
    sample = known.orderBy(F.xxhash64(doc_id), doc_id).limit(params.max_train_docs)
    texts = docs.select(doc_id, text).join(F.broadcast(sample), doc_id)

    def run(batches):
        for batch in batches:
            bags = []
            for part in pieces_of(batch.column(0), params.piece_bytes):
                x, start = encode_bags(part, params)
                bags += [b.astype("<f4").tobytes() for b in np.split(x, start[1:])]
            yield pa.RecordBatch.from_arrays([batch.column(1), batch.column(2), pa.array(bags, pa.binary())], names=["id", "label", "bag"])

    rows = texts.select(text, F.col(doc_id).cast("string"), F.col("_label").cast("double")).mapInArrow(run, "id string, label double, bag binary").collect()
    rows.sort(key=lambda r: (r["id"], r["bag"]))
    y = np.array([float(r["label"] > 0) for r in rows])
    if len(set(y.tolist())) < 2:
        return {"prior": float((y.sum() + 1) / (len(y) + 2))}
    width = N_STATS + params.hashed
    return fit([np.frombuffer(r["bag"], "<f4").reshape(-1, width) for r in rows], y, params)


def score(docs: DataFrame, model: dict, params: MilParams = MilParams(), text: str = "text", name: str = "score") -> DataFrame:
    """Add the score of every whole text, between 0 and 1."""
    base = docs.select([c for c in docs.columns if c != name])
    if "prior" in model:
        return base.withColumn(name, F.lit(model["prior"]))
    schema = T.StructType([*base.schema.fields, T.StructField(name, T.DoubleType(), False)])

    def run(batches):
        for batch in batches:
            scores = []
            for part in pieces_of(batch.column(batch.schema.get_field_index(text)), params.piece_bytes):
                x, start = encode_bags(part, params)
                scores.append(forward(model, (x - model["mean"]) / model["scale"], start)["p"])
            yield pa.RecordBatch.from_arrays([*batch.columns, pa.array(np.concatenate(scores) if scores else [], pa.float64())], names=schema.names)

    return base.mapInArrow(run, schema)


def filter_good(docs: DataFrame, labels: DataFrame, params: MilParams = MilParams()) -> DataFrame:
    """The documents whose score reaches the threshold."""
    model = train(docs, labels, params)
    if "prior" in model:
        return docs
    name = free_names(docs, "score")[0]
    return score(docs, model, params, name=name).where(F.col(name) >= params.threshold).select(docs.columns)


def stage(spark: SparkSession, docs: DataFrame, sf_dir: str) -> DataFrame:
    return filter_good(docs, table(spark, sf_dir, "labels"))


def query(spark: SparkSession, sf_dir: str) -> DataFrame:
    params = MilParams()
    docs = table(spark, sf_dir, "documents").select("doc_id", "text")
    scored = score(docs, train(docs, table(spark, sf_dir, "labels"), params), params)
    return scored.select("doc_id", F.coalesce(held_out(F.col("doc_id")), F.lit(False)).alias("held_out"), "score", (F.col("score") >= params.threshold).cast("int").alias("predicted"))
