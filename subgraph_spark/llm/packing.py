"""Best-fit packing by length patterns and non-negative least squares.

The plan is made from the histogram of piece lengths alone, which has at most ``limit`` bins whatever the
number of texts. Patterns of one to three pieces that fill a sequence exactly are enumerated; repeat counts
that fit the histogram are found by non-negative least squares and rounded to the nearest whole number, one at
least, within what is there, best supported patterns first. The same is done with the histogram that is left
until it has no exact pattern any more, so that least squares also place what is rare. Only then the residual is
packed by best fit, again as patterns with repeat counts. Pieces take their places without any plan of data
size: the r-th piece of a length goes to the slot whose range of ranks holds r.

Ranks within a length need no sort and no task per length: every partition counts its own pieces, a small
table of (partition, length) counts gives the offsets, and ranks are local place plus offset.

Defined results: a null text is empty and still holds its end id; equal texts are separate pieces; an empty
table gives an empty result.
"""

from __future__ import annotations

from collections.abc import Iterable, Iterator
from itertools import pairwise

import numpy as np
import pyarrow as pa
from pyspark import TaskContext
from pyspark.sql import DataFrame, Window
from pyspark.sql import functions as F

from subgraph_spark.llm import textbuf, word_bpe
from subgraph_spark.session import cut

Plan = list[tuple[tuple[int, ...], int]]
#: Fitted repeats below this wait for the next fit.
WEAK = 0.02


def exact_patterns(counts: np.ndarray) -> np.ndarray:
    """All multisets of two or three present lengths that sum to the limit, as rows (a >= b >= c, 0 for none)."""
    limit = len(counts) - 1
    have = np.flatnonzero(counts[: limit])
    have = have[have > 0]
    present = counts > 0
    a = have[(2 * have >= limit)]
    pairs = a[present[limit - a] & (limit - a > 0)]
    out = [np.column_stack([pairs, limit - pairs, np.zeros_like(pairs)])]
    for x in have[3 * have >= limit]:
        b = have[(have <= x) & (2 * have >= limit - x) & (have < limit - x)]
        b = b[present[limit - x - b]]
        out.append(np.column_stack([np.full_like(b, x), b, limit - x - b]))
    return np.concatenate(out)


def fit_repeats(patterns: np.ndarray, counts: np.ndarray, rounds: int = 60) -> np.ndarray:
    """Non-negative repeats x that minimise the squared error of pattern sums against the histogram.

    Multiplicative updates keep every x non-negative and never need the matrix: a pattern is its slots.
    """
    if not len(patterns):
        return np.zeros(0)
    h = counts.astype(float).copy()
    h[0] = 0
    n = len(h)

    def bins(x: np.ndarray) -> np.ndarray:
        y = sum(np.bincount(patterns[:, k], x, n) for k in range(patterns.shape[1]))
        y[0] = 0
        return y

    top = h[patterns].sum(1)
    uses = np.bincount(patterns.ravel(), minlength=n).astype(float)
    share = np.where(patterns > 0, h[patterns] / np.maximum(uses[patterns], 1), np.inf)
    x = share.min(1) + 1e-9
    for _ in range(rounds):
        x *= top / np.maximum(bins(x)[patterns].sum(1), 1e-12)
    return x


def whole_repeats(patterns: np.ndarray, x: np.ndarray, left: np.ndarray, least: float) -> Plan:
    """Repeats of at least ``least`` rounded to whole numbers above 0, highest first, as far as the histogram still
    holds all of a pattern's pieces; lowers ``left``."""
    plan: Plan = []
    for k in np.argsort(-x, kind="stable"):
        if x[k] < least:
            break
        slots = tuple(int(v) for v in patterns[k] if v)
        want = max(1, int(x[k] + 0.5))
        for v in set(slots):
            want = min(want, int(left[v]) // slots.count(v))
        if want:
            for v in slots:
                left[v] -= want
            plan.append((slots, want))
    return plan


def fitted(left: np.ndarray) -> Plan:
    """Patterns with repeats by least squares, refitted on what is left until no exact pattern is; lowers ``left``.

    Weak patterns wait for the next fit, as long as a fit places a quarter of what is left without them.
    """
    plan: Plan = []
    while len(patterns := exact_patterns(left)):
        x, before = fit_repeats(patterns, left), left.sum()
        plan += whole_repeats(patterns, x, left, WEAK)
        if 4 * left.sum() > 3 * before:
            plan += whole_repeats(patterns, x, left, 0.0)
        if left.sum() == before:  # patterns that need a length more often than it is left
            break
    return plan


def best_fit(left: np.ndarray) -> Plan:
    """Best-fit decreasing on the histogram, many equal sequences at a time; lowers ``left`` to zero."""
    limit = len(left) - 1
    many = left.tolist()
    many[0] = 1  # a stop
    down = list(range(limit + 1))  # towards the longest length of at most v that is left

    def longest(v: int) -> int:
        found = v
        while not many[found]:
            found = down[found] if down[found] < found else found - 1
        while v > found:
            down[v], v = found, down[v] if down[v] < v else v - 1
        return found

    plan: Plan = []
    while top := longest(limit):
        slots, room = [top], limit - top
        used = {top: 1}
        while v := longest(min(room, top)):
            if many[v] <= used.get(v, 0):
                v = longest(v - 1)
                while v and many[v] <= used.get(v, 0):
                    v = longest(v - 1)
                if not v:
                    break
            slots.append(v)
            used[v] = used.get(v, 0) + 1
            room -= v
        repeat = min(many[v] // c for v, c in used.items())
        for v in slots:
            many[v] -= repeat
        plan.append((tuple(slots), repeat))
    left[:] = 0
    return plan


def make_plan(counts: np.ndarray) -> Plan:
    """Patterns with repeats that use every piece of the histogram exactly once."""
    left = counts.astype(np.int64).copy()
    left[0] = 0
    plan: Plan = []
    limit = len(left) - 1
    if left[limit]:
        plan.append(((limit,), int(left[limit])))
        left[limit] = 0
    plan += fitted(left)
    return plan + best_fit(left)


def slot_table(plan: Plan, limit: int) -> dict[str, np.ndarray]:
    """Ranges of ranks by length: from rank ``first`` on, a piece goes to sequence + (rank - first) at offset."""
    taken = np.zeros(limit + 1, np.int64)
    rows, sequence = [], 0
    for slots, repeat in plan:
        at = 0
        for v in slots:
            rows.append((v, taken[v], sequence, at))
            taken[v] += repeat
            at += v
        sequence += repeat
    rows.sort()
    length, first, seq, at = (np.array(c, np.int64) for c in zip(*rows, strict=True)) if rows else (np.zeros(0, np.int64),) * 4
    return {"length": length, "first": first, "sequence": seq, "offset": at, "from": np.searchsorted(length, np.arange(limit + 2))}


def place(table: dict[str, np.ndarray], length: np.ndarray, rank: np.ndarray) -> tuple[np.ndarray, np.ndarray]:
    """(sequence, offset) of pieces by length and rank."""
    order = np.lexsort((rank, length))
    l, r = length[order], rank[order]
    k = np.empty(len(l), np.int64)
    for v, a, b in zip(*(x.tolist() for x in _groups(l)), strict=True):
        lo, hi = table["from"][v], table["from"][v + 1]
        k[a:b] = lo + np.searchsorted(table["first"][lo:hi], r[a:b], "right") - 1
    seq, off = np.empty(len(l), np.int64), np.empty(len(l), np.int64)
    seq[order] = table["sequence"][k] + r - table["first"][k]
    off[order] = table["offset"][k]
    return seq, off


def _groups(sorted_values: np.ndarray) -> tuple[np.ndarray, np.ndarray, np.ndarray]:
    values, first = np.unique(sorted_values, return_index=True)
    return values, first, np.append(first[1:], len(sorted_values))


PIECES = "piece int, start long, length long, ids_crc32 long"


def pieces(docs: DataFrame, path: str, limit: int, end_id: int, key: str, text: str) -> DataFrame:
    """Pieces of every text with the partition and the place among the partition's pieces of that length."""
    kind = docs.schema[key].dataType.simpleString()

    def run(batches: Iterable[pa.RecordBatch]) -> Iterator[pa.RecordBatch]:
        bpe = word_bpe.load(path)
        seen = np.zeros(limit + 1, np.int64)
        task = TaskContext.get().partitionId()
        for part in textbuf.chunks(batches, "t", word_bpe.CHUNK):
            ids, at = bpe.encode_batch([t or "" for t in part.column("t").to_pylist()])
            rows = [(d, *p) for d, (a, b) in enumerate(pairwise(at.tolist())) for p in word_bpe.piece_rows(ids[a:b], end_id, limit)]
            doc, piece, start, length, crc = (np.array(c, np.int64) for c in zip(*rows, strict=True))
            order = np.argsort(length, kind="stable")
            values, first, last = _groups(length[order])
            local = np.empty(len(doc), np.int64)
            local[order] = np.arange(len(doc)) - np.repeat(first, last - first) + seen[length[order]]
            seen[values] += last - first
            cols = [part.column("k").take(pa.array(doc)), pa.array(piece, pa.int32()), *(pa.array(x) for x in (start, length, crc))]
            cols += [pa.array(np.full(len(doc), task, np.int32)), pa.array(local)]
            yield pa.RecordBatch.from_arrays(cols, [key, "piece", "start", "length", "ids_crc32", "_part", "_local"])

    return docs.select(F.col(key).alias("k"), F.col(text).alias("t")).mapInArrow(run, f"`{key}` {kind}, {PIECES}, _part int, _local long")


def pack(docs: DataFrame, path: str, limit: int = 2048, end_id: int = 0, key: str = "doc_id", text: str = "text") -> DataFrame:
    """One row per piece with sequence_id and offset; sequences hold at most ``limit`` tokens, gapless from 0."""
    kind = docs.schema[key].dataType.simpleString()
    table = cut(pieces(docs, path, limit, end_id, key, text))
    local = table.groupBy("_part", "length").agg(F.count("*").alias("n"))
    counts = np.zeros(limit + 1, np.int64)
    for row in local.groupBy("length").agg(F.sum("n").alias("n")).collect():  # at most ``limit`` rows
        counts[row["length"]] = row["n"]
    slots = docs.sparkSession.sparkContext.broadcast(slot_table(make_plan(counts), limit))
    before = Window.partitionBy("length").orderBy("_part").rowsBetween(Window.unboundedPreceding, -1)
    base = local.select("_part", "length", F.coalesce(F.sum("n").over(before), F.lit(0)).alias("_base"))
    ranked = table.join(base, ["_part", "length"]).withColumn("_rank", F.col("_base") + F.col("_local"))

    def run(batches: Iterable[pa.RecordBatch]) -> Iterator[pa.RecordBatch]:
        for b in batches:
            if b.num_rows:
                seq, off = place(slots.value, b.column("length").to_numpy(), b.column("_rank").to_numpy())
                cols = [b.column(n) for n in (key, "piece", "start", "length", "ids_crc32")] + [pa.array(seq), pa.array(off)]
                yield pa.RecordBatch.from_arrays(cols, [key, "piece", "start", "length", "ids_crc32", "sequence_id", "offset"])

    return ranked.select(key, "piece", "start", "length", "ids_crc32", "_rank").mapInArrow(
        run, f"`{key}` {kind}, {PIECES}, sequence_id long, offset long"
    )
