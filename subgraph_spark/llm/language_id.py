"""Language identification: averaged hashed subword embeddings, linear softmax, calibrated rejection.

A text is the average of the embeddings of its hashed byte n-grams within lower-cased words; a linear layer
and a softmax give the languages. Embeddings and weights are trained by stochastic gradient descent in
numpy on a bounded sample of labelled rows: the first ``per_label`` rows of each label in the order of a hash
of the text and the id. A share of the sample is held back to calibrate: a temperature that minimises log-loss,
and what a text must reach to be accepted. As a softmax is sure of a label for letters at random too, that is two
numbers: the score, and how familiar the text is, the mean log share of its n-grams among those of the training
texts (each label with equal weight). Both limits are the ``reject`` quantile over pieces of the held-back texts as
long as the text, in steps of ``LENGTHS``, so that short clean texts are held against short pieces. Text of letters
in no order, markup and other scripts is unfamiliar; a language near to a trained one may pass.

For prediction the embedding table times the weights is one small table of logits per n-gram, so a text
costs one lookup per n-gram. All texts are read whole.

Defined results: ``und`` with score 0 and rejected for null texts and texts without a letter, and for every
text when no labelled row exists; rows are independent, and an empty table gives an empty result.
"""

from __future__ import annotations

from collections.abc import Iterable, Iterator
from dataclasses import dataclass

import numpy as np
import pyarrow as pa
import regex
from pyspark.sql import Column, DataFrame, Window
from pyspark.sql import functions as F

from subgraph_spark.llm import textbuf

UNKNOWN = "und"
ORDERS = (1, 2, 3, 4)
LETTER = regex.compile(r"\p{L}")
#: Non-blank bytes of the pieces that calibrate.
LENGTHS = (1, 4, 16, 64, 256)
PIECES = 8
RARE = 1e-7


@dataclass(frozen=True)
class Model:
    labels: list[str]
    logits: np.ndarray  # (buckets + 1, labels): embedding times weights over temperature; the last row is zero
    bias: np.ndarray
    familiar: np.ndarray  # (buckets + 1,): log share among the n-grams of the training texts; the last is zero
    thresholds: np.ndarray  # least score for each of LENGTHS
    floors: np.ndarray  # least familiarity for each of LENGTHS


def grams(texts: list[str], buckets: int) -> tuple[np.ndarray, np.ndarray]:
    """Bucket numbers of all byte n-grams inside words, and where each text's part begins; (T, orders) layout."""
    raw, offsets = textbuf.buffer(pa.array([t.lower() for t in texts], pa.large_string()))
    return gram_table(raw, offsets, buckets), offsets


def gram_table(raw: np.ndarray, offsets: np.ndarray, buckets: int) -> np.ndarray:
    """For each byte the buckets of the n-grams that end there; ``buckets`` where none does."""
    n = len(raw)
    blank = textbuf.SPACE[raw]
    code = textbuf.BYTE_CODE[raw]
    fresh = np.zeros(n + 1, bool)
    fresh[offsets] = True
    out = np.full((n, len(ORDERS)), buckets, np.int32)
    h = code.copy()
    ok = ~blank
    for k, order in enumerate(ORDERS):
        if order > 1:
            # a wider n-gram: the code of the byte before, and no border between
            prev = np.zeros(n, bool)
            prev[1:] = ok[:-1]
            prev[:n][fresh[:n]] = False
            before = np.empty_like(h)
            before[1:], before[:1] = h[:-1], 0
            ok = prev & ~blank
            h = before * textbuf.MULTIPLIER + code
        out[ok, k] = (textbuf.mix64(h[ok] + textbuf.U64(order)) % textbuf.U64(buckets)).astype(np.int32)
    return out


def train(texts: list[str], labels: list[str], buckets: int = 1 << 16, dim: int = 16, epochs: int = 5, rate: float = 0.5, hold: float = 0.2, reject: float = 0.001, seed: int = 7) -> Model:
    """Plain SGD, one text a step; the last ``hold`` share of the shuffled texts calibrates."""
    names = sorted(set(labels))
    if not names:
        return Model([], np.zeros((buckets + 1, 0)), np.zeros(0), np.zeros(buckets + 1), np.ones(len(LENGTHS)), np.zeros(len(LENGTHS)))
    rng = np.random.default_rng(seed)
    order = rng.permutation(len(texts))
    y = np.array([names.index(x) for x in labels])
    bags, sizes = [], []
    for t in texts:
        g, count = np.unique(grams([t], buckets)[0], return_counts=True)
        keep = g < buckets
        sizes.append(max(1, count[keep].sum()))
        bags.append((g[keep], count[keep] / sizes[-1]))
    cut = len(order) - int(hold * len(order)) if len(order) >= 10 else len(order)
    emb = rng.normal(0, 1 / dim, (buckets, dim))
    w = np.zeros((dim, len(names)))
    bias = np.zeros(len(names))
    for epoch in range(epochs):
        step = rate * (1 - epoch / epochs)
        for i in rng.permutation(order[:cut]):
            g, f = bags[i]
            if not len(g):
                continue
            x = f @ emb[g]
            z = x @ w + bias
            p = np.exp(z - z.max())
            p /= p.sum()
            p[y[i]] -= 1
            emb[g] -= step * len(g) ** 0.5 * np.outer(f, w @ p)
            w -= step * np.outer(x, p)
            bias -= 0.1 * step * p
    table = np.zeros((buckets + 1, len(names)))
    table[:buckets] = emb @ w
    held = order[cut:] if cut < len(order) else order
    z = np.array([bags[i][1] @ table[bags[i][0]] + bias for i in held])

    def loss(t: float) -> float:
        s = z / t
        s = s - s.max(1, keepdims=True)
        return float(-np.mean(s[np.arange(len(held)), y[held]] - np.log(np.exp(s).sum(1))))

    heat = min((0.05 * 1.25**k for k in range(24)), key=loss)
    seen = np.zeros(buckets)
    for label in range(len(names)):
        of_label = np.zeros(buckets)
        for i in order[:cut]:
            if y[i] == label:
                of_label[bags[i][0]] += bags[i][1] * sizes[i]
        seen += of_label / max(1.0, of_label.sum()) / len(names)
    familiar = np.append(np.log(seen + RARE), 0.0)
    logits, bias = (table / heat).astype(np.float32), bias / heat
    thresholds, floors = limits([texts[i] for i in held], logits, bias, familiar, reject)
    return Model(names, logits, bias, familiar, thresholds, floors)


def limits(texts: list[str], logits: np.ndarray, bias: np.ndarray, familiar: np.ndarray, reject: float) -> tuple[np.ndarray, np.ndarray]:
    """Least score and least familiarity for each of LENGTHS, from evenly spaced pieces of the texts."""
    buckets = len(familiar) - 1
    found: dict[int, list[tuple[float, float]]] = {length: [] for length in LENGTHS}
    for text in texts:
        g = grams([text], buckets)[0]
        g = g[g[:, 0] < buckets]
        n = np.concatenate([[0], np.cumsum((g < buckets).sum(1))])
        z = np.concatenate([np.zeros((1, len(bias))), np.cumsum(logits[g].sum(1, dtype=np.float64), 0)])
        f = np.concatenate([[0.0], np.cumsum(familiar[g].sum(1))])
        for length in LENGTHS:
            if len(g) < length:
                break
            at = np.unique(np.linspace(0, len(g) - length, PIECES).astype(int))
            many = n[at + length] - n[at]
            part = (z[at + length] - z[at]) / many[:, None] + bias
            p = np.exp(part - part.max(1, keepdims=True))
            found[length] += zip((p / p.sum(1, keepdims=True)).max(1), (f[at + length] - f[at]) / many, strict=True)
    thresholds, floors = [0.0], [-np.inf]
    for length in LENGTHS:
        if found[length]:
            score, f = np.quantile(np.array(found[length]), reject, 0, method="lower")
        else:
            score, f = thresholds[-1], floors[-1]
        thresholds.append(score)
        floors.append(f)
    return np.array(thresholds[1:]), np.array(floors[1:])


def labelled_sample(docs: DataFrame, per_label: int = 300, key: str = "doc_id", text: str = "text", label: str = "lang") -> DataFrame:
    """A bounded sample: for each label the first rows in the order of a hash.

    Which rows these are is found on labels and hashes alone, by a partial top-k before the shuffle; their texts are
    then read by a broadcast of at most per_label hashes a label.
    """
    known = docs.where(F.col(label).isNotNull() & F.col(text).isNotNull())
    h = F.xxhash64(F.col(key), F.length(text), F.lit(1))
    slim = known.select(F.col(label).alias("y"), h.alias("h")).distinct()
    picked = slim.withColumn("r", F.row_number().over(Window.partitionBy("y").orderBy("h"))).where(F.col("r") <= per_label).select("y", "h")
    rows = known.select(F.col(key).alias("k"), F.col(label).alias("y"), h.alias("h"), F.col(text).alias("t"))
    return rows.join(F.broadcast(picked), ["y", "h"], "left_semi").dropDuplicates(["y", "h"]).select("y", "t", "h", "k")


def fit(docs: DataFrame, per_label: int = 300, **options) -> Model:
    """Trains on the bounded sample: per_label texts of each label, collected to the driver."""
    rows = sorted(labelled_sample(docs, per_label).collect(), key=lambda r: (r["h"], str(r["y"])))
    return train([r["t"] for r in rows], [r["y"] for r in rows], **options)


def judge(column: pa.Array, model: Model) -> tuple[list[str], np.ndarray, np.ndarray]:
    """Language, calibrated score and acceptance of each text of an Arrow column."""
    labels, table = model.labels, model.logits
    buckets = len(table) - 1
    texts = [t or "" for t in column.to_pylist()]
    letters = np.array([LETTER.search(t) is not None for t in texts])
    raw, offsets = textbuf.buffer(pa.array([t.lower() for t in texts], pa.large_string()))
    g = gram_table(raw, offsets, buckets)
    count = np.concatenate([[0], np.cumsum((g < buckets).sum(1))])
    n = count[offsets[1:]] - count[offsets[:-1]]
    filled = np.concatenate([[0], np.cumsum(g[:, 0] < buckets)])
    length = np.maximum(0, np.searchsorted(LENGTHS, filled[offsets[1:]] - filled[offsets[:-1]], "right") - 1)
    cum = np.concatenate([[0.0], np.cumsum(model.familiar[g].sum(1))])
    familiarity = (cum[offsets[1:]] - cum[offsets[:-1]]) / np.maximum(n, 1)
    z = np.zeros((len(texts), len(labels)))
    for c in range(len(labels)):
        cum = np.concatenate([[0.0], np.cumsum(table[:, c][g].sum(1, dtype=np.float64))])
        z[:, c] = cum[offsets[1:]] - cum[offsets[:-1]]
    z = z / np.maximum(n, 1)[:, None] + model.bias
    best, score = np.zeros(len(texts), int), np.zeros(len(texts))
    if labels:
        p = np.exp(z - z.max(1, keepdims=True))
        p /= p.sum(1, keepdims=True)
        best, score = p.argmax(1), p.max(1)
    sure = letters & bool(labels)
    names = [labels[b] if s else UNKNOWN for b, s in zip(best, sure, strict=True)]
    score = np.where(sure, score, 0.0)
    return names, score, sure & (score >= model.thresholds[length]) & (familiarity >= model.floors[length])


def predict(docs: DataFrame, model: Model, key: str = "doc_id", text: str = "text") -> DataFrame:
    """Key, lang_pred, score and accepted of every text."""
    kind = docs.schema[key].dataType.simpleString()
    shared = docs.sparkSession.sparkContext.broadcast(model)

    def run(batches: Iterable[pa.RecordBatch]) -> Iterator[pa.RecordBatch]:
        for part in textbuf.chunks(batches, "t", textbuf.CHUNK // 2):
            names, score, accepted = judge(part.column("t"), shared.value)
            cols = [part.column("k"), pa.array(names, pa.string()), pa.array(score), pa.array(accepted)]
            yield pa.RecordBatch.from_arrays(cols, [key, "lang_pred", "score", "accepted"])

    return docs.select(F.col(key).alias("k"), F.col(text).alias("t")).mapInArrow(run, f"`{key}` {kind}, lang_pred string, score double, accepted boolean")


def held_out(key: Column, modulus: int = 4, rest: int = 2) -> Column:
    """True for ids kept from training: crc32 of the id as text leaves ``rest``; a null id counts as ""."""
    return F.crc32(F.coalesce(key.cast("string"), F.lit("")).cast("binary")) % modulus == rest


def keep_accepted(docs: DataFrame, model: Model, text: str = "text") -> DataFrame:
    """The rows of docs whose text the model accepts, in one pass without a join."""
    shared = docs.sparkSession.sparkContext.broadcast(model)

    def run(batches: Iterable[pa.RecordBatch]) -> Iterator[pa.RecordBatch]:
        for part in textbuf.chunks(batches, text, textbuf.CHUNK // 2):
            _, _, accepted = judge(part.column(text), shared.value)
            yield part.filter(pa.array(accepted))

    return docs.mapInArrow(run, docs.schema)
