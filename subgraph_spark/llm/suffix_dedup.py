"""Exact removal of repeated byte strings with suffix arrays by two-stage sorting.

A byte goes if it is covered by a string of ``SPAN`` bytes that also starts anywhere else. Finding these is
split so that no task needs the whole text:

1. Every window of SPAN bytes has an anchor, the smallest hashed K-gram in it, which depends on the window's
   content alone; equal windows have equal anchors at equal places. Consecutive windows with the same anchor
   occurrence form a run (about 80 bytes apart). Windows of different anchors are never equal.
2. Anchors are counted; runs whose anchor occurs once are not repeated at all. The others are counted by
   (anchor, hash of the run's bytes). Runs whose bytes occur again are repeated as a whole. Neither needs its
   text again.
3. What is left, runs of an anchor with several distinct contents, goes with its text to buckets by anchor.
   A bucket's suffix array comes from two-stage sorting: only suffixes smaller than their successors are
   sorted directly, the others are induced by scanning the character buckets in order. Adjacent common
   prefixes of SPAN bytes or more mark repeated windows.

Anchors with many distinct runs are divided by the place of the anchor in the window and the bytes that all
windows of that place share, which again keeps equal windows together.

Defined results: a null text is empty; texts shorter than SPAN keep all bytes; repeated rows count as
occurrences of each other; a row with a null id keeps all bytes but counts for others; rows with equal ids are
rows of their own; an empty table gives no rows.
"""

from __future__ import annotations

import hashlib
from collections.abc import Iterable, Iterator

import numpy as np
import pyarrow as pa
from pyspark.sql import DataFrame
from pyspark.sql import functions as F

from subgraph_spark.llm import textbuf
from subgraph_spark.session import cut, discard, stored

SPAN = 200
GRAM = 40
WIDE = SPAN - GRAM + 1  # K-grams in a window
PLACE = 26  # bits of a place within a piece; longer texts are seen in overlapping pieces
PIECE = 1 << 24
#: Bytes of text in one suffix array, and distinct runs of an anchor beyond which it is divided in PARTS.
BUCKET, MANY, PARTS = 1 << 20, 4000, 8
U64 = np.uint64
ROW = "_row"


def pieces(raw: np.ndarray, offsets: np.ndarray) -> Iterator[tuple[np.ndarray, np.ndarray, np.ndarray, int]]:
    """(bytes, offsets, document numbers, place of the first byte): a chunk, or parts of one long text."""
    if len(raw) <= PIECE or len(offsets) > 2:
        yield raw, offsets, np.arange(len(offsets) - 1), 0
        return
    for at in range(0, max(1, len(raw) - SPAN + 1), PIECE):
        part = raw[at : at + PIECE + SPAN - 1]
        yield part, np.array([0, len(part)]), np.array([0]), at


def runs(raw: np.ndarray, offsets: np.ndarray) -> dict[str, np.ndarray]:
    """doc, start, length (windows), off (place of the anchor from start), anchor and run hashes."""
    n = len(raw)
    names = ("doc", "start", "length", "off", "anchor", "run")
    if n < SPAN:
        return {k: np.zeros(0, U64 if k in ("anchor", "run") else np.int64) for k in names}
    cum = textbuf.prefix_hash(raw)
    at = np.arange(n - GRAM + 1)
    gram = textbuf.range_hash(cum, at, at + GRAM)
    packed = (gram & ~U64((1 << PLACE) - 1)) | at.astype(U64)
    low, width = packed, 1
    while 2 * width <= WIDE:
        low = np.minimum(low[: len(low) - width], low[width:])
        width *= 2
    if width < WIDE:
        low = np.minimum(low[: len(low) - (WIDE - width)], low[WIDE - width :])
    where = (low & U64((1 << PLACE) - 1)).astype(np.int64)  # of the anchor, for each window start
    valid = np.zeros(n + 1, np.int32)
    long = np.diff(offsets) >= SPAN
    np.add.at(valid, offsets[:-1][long], 1)
    np.add.at(valid, offsets[1:][long] - SPAN + 1, -1)
    ok = np.cumsum(valid)[: len(where)] > 0
    fresh = np.ones(len(where), bool)
    fresh[1:] = (where[1:] != where[:-1]) | ~ok[:-1]
    fresh[offsets[:-1][offsets[:-1] < len(where)]] = True
    start = np.flatnonzero(fresh & ok)
    stop = np.ones(len(where), bool)
    stop[:-1] = fresh[1:] | ~ok[1:]
    end = np.flatnonzero(stop & ok)
    doc = np.searchsorted(offsets, start, "right") - 1
    anchor = gram[where[start]]
    run = textbuf.range_hash(cum, start, end + SPAN)
    return dict(zip(names, (doc, start - offsets[doc], end - start + 1, where[start] - start, anchor, run), strict=True))


def run_rows(docs: DataFrame) -> DataFrame:
    """Rows of all runs of docs (k, t); ``place`` packs start, length and off as start << 16 | length << 8 | off."""
    kind = docs.schema["k"].dataType.simpleString()

    def work(batches: Iterable[pa.RecordBatch]) -> Iterator[pa.RecordBatch]:
        for part in textbuf.chunks(batches, "t"):
            for raw, offsets, number, base in pieces(*textbuf.buffer(part.column("t"))):
                r = runs(raw, offsets)
                place = (r["start"] + base) << 16 | r["length"] << 8 | r["off"]
                cols = [part.column("k").take(pa.array(number[r["doc"]])), *(pa.array(x.view(np.int64)) for x in (place, r["anchor"], r["run"]))]
                yield pa.RecordBatch.from_arrays(cols, ["k", "place", "anchor", "run"])

    return docs.mapInArrow(work, f"k {kind}, place long, anchor long, run long")


def anchors(docs: DataFrame) -> DataFrame:
    """(anchor) of all runs of docs (k, t)."""

    def work(batches: Iterable[pa.RecordBatch]) -> Iterator[pa.RecordBatch]:
        for part in textbuf.chunks(batches, "t"):
            for raw, offsets, _, _ in pieces(*textbuf.buffer(part.column("t"))):
                yield pa.RecordBatch.from_arrays([pa.array(runs(raw, offsets)["anchor"].view(np.int64))], ["anchor"])

    return docs.select("t").mapInArrow(work, "anchor long")


def smaller_than_next(t: np.ndarray) -> np.ndarray:
    """True where the suffix is smaller than its successor; the last one is not."""
    n = len(t)
    differs = np.zeros(n, bool)
    differs[:-1] = t[:-1] != t[1:]
    differs[-1:] = True
    at = np.where(differs, np.arange(n), n)
    at = np.minimum.accumulate(at[::-1])[::-1]  # the next place whose byte differs from its successor
    up = np.zeros(n, bool)
    up[:-1] = t[:-1] < t[1:]
    return up[at]


def suffix_array(t: np.ndarray, depth: int = SPAN) -> np.ndarray:
    """Suffixes of t in order of their first ``depth`` bytes, by two-stage sorting."""
    n = len(t)
    if n == 0:
        return np.zeros(0, np.int64)
    small = smaller_than_next(t)
    data = t.tobytes()
    direct = np.array(sorted(np.flatnonzero(small).tolist(), key=lambda i: data[i : i + depth]), np.int64)
    border = np.searchsorted(t[direct], np.arange(257))
    waiting: list[list[np.ndarray]] = [[] for _ in range(256)]
    waiting[t[-1]].append(np.array([n - 1]))
    out = []

    def induce(batch: np.ndarray, c: int) -> np.ndarray:
        """Sends predecessors that are larger than their successors to their buckets; returns those of bucket c."""
        p = batch[batch > 0] - 1
        p = p[~small[p]]
        first = t[p]
        own = p[first == c]
        far = p[first != c]
        if len(far):
            first = t[far]
            order = np.argsort(first, kind="stable")
            far, first = far[order], first[order]
            cuts = np.flatnonzero(first[1:] != first[:-1]) + 1
            for part in np.split(far, cuts):
                waiting[t[part[0]]].append(part)
        return own

    for c in range(256):
        batch = np.concatenate(waiting[c]) if waiting[c] else np.zeros(0, np.int64)
        waiting[c] = []
        while len(batch):
            out.append(batch)
            batch = induce(batch, c)
        sorted_ones = direct[border[c] : border[c + 1]]
        if len(sorted_ones):
            out.append(sorted_ones)
            induce(sorted_ones, c)
    return np.concatenate(out)


def common_prefixes(t: np.ndarray, order: np.ndarray, depth: int = SPAN) -> np.ndarray:
    """Common prefix of each place in order with the one before, in whole 8-byte words up to depth; the first is 0."""
    words = np.zeros(len(t), U64)
    for k in range(8):
        words[: len(t) - k] |= t[k:].astype(U64) << U64(8 * k)
    out = np.zeros(len(order), np.int64)
    alive = np.arange(1, len(order))
    for j in range(depth // 8):
        a, b = order[alive] + 8 * j, order[alive - 1] + 8 * j
        alive = alive[words[a] == words[b]]
        out[alive] += 8
    return out


def repeated_windows(t: np.ndarray, valid: np.ndarray) -> np.ndarray:
    """True at each valid window start whose SPAN bytes also start at another valid place."""
    order = suffix_array(t)
    order = order[valid[order]]
    same = common_prefixes(t, order) >= SPAN
    hit = same.copy()
    hit[:-1] |= same[1:]
    out = np.zeros(len(t), bool)
    out[order[hit]] = True
    return out


def _segments(part: pa.RecordBatch) -> pa.RecordBatch:
    """Text of the runs listed for each document, divided where the anchor has many runs."""
    out: dict[str, list] = {x: [] for x in ("bucket", "doc", "start", "single", "bytes")}
    texts = part.column("t").to_pylist()
    for d, listed in enumerate(part.column("runs").to_pylist()):
        for r in listed:
            s, n = r["start"], r["length"]
            if not r["many"]:
                cuts = [(s, n, r["anchor"])]
            else:
                raw = np.frombuffer(texts[d][s : s + n + SPAN - 1], np.uint8)
                cum, step = textbuf.prefix_hash(raw), -(-WIDE // PARTS)
                cuts = []
                for j in range(PARTS):  # windows that hold the anchor at place step*j .. step*j+step-1
                    a, b = max(0, r["off"] - step * (j + 1) + 1), min(n, r["off"] - step * j + 1)
                    if a < b:
                        core = r["off"] - step * j
                        key = textbuf.range_hash(cum, np.array([core]), np.array([core - step + 1 + SPAN]))
                        cuts.append((s + a, b - a, int((key + U64(j)).view(np.int64)[0])))
            for a, m, bucket in cuts:
                for x, v in zip(out, (bucket, d, a, r["single"], texts[d][a : a + m + SPAN - 1]), strict=True):
                    out[x].append(v)
    cols = [pa.array(out["bucket"], pa.int64()), part.column("k").take(pa.array(out["doc"], pa.int64())), pa.array(out["start"], pa.int64()), pa.array(out["single"], pa.bool_()), pa.array(out["bytes"], pa.binary())]
    return pa.RecordBatch.from_arrays(cols, ["bucket", "k", "start", "single", "bytes"])


def _sorted_bucket(table: pa.Table) -> pa.RecordBatch:
    """Ranges of repeated windows of the runs that occur once, for whole buckets held in table."""
    t, offsets = textbuf.buffer(table.column("bytes"))
    valid = np.zeros(len(t) + 1, np.int32)
    np.add.at(valid, offsets[:-1], 1)
    np.add.at(valid, offsets[1:] - SPAN + 1, -1)
    hit = repeated_windows(t, np.cumsum(valid)[: len(t)] > 0)
    starts, ends, _ = textbuf.spans_of(hit, offsets)
    row = np.searchsorted(offsets, starts, "right") - 1
    keep = table.column("single").to_numpy(zero_copy_only=False).astype(bool)[row]
    starts, ends, row = starts[keep], ends[keep], row[keep]
    base = table.column("start").to_numpy()[row] - offsets[row]
    keys = table.column("k").combine_chunks().take(pa.array(row))
    return pa.RecordBatch.from_arrays([keys, pa.array(starts + base), pa.array(ends + base)], ["k", "first", "last"])


def repeated_ranges(docs: DataFrame) -> DataFrame:
    """(k, first, last): window starts first..last-1 of text k are repeated, for docs (k, t as binary)."""
    kind = docs.schema["k"].dataType.simpleString()
    start, length, off = F.shiftright("place", 16), F.shiftright("place", 8).bitwiseAND(F.lit(255)), F.col("place").bitwiseAND(F.lit(255))
    # most anchors occur once: their rows end at the first join. Both of its sides are exchanged for it alone, so
    # that the rows of an anchor with many copies can be split over tasks
    shared = stored(anchors(docs).groupBy("anchor").agg(F.count("*").alias("n")).where("n > 1").select("anchor"))
    rows = stored(run_rows(docs).join(shared, "anchor", "left_semi"))
    discard(shared)
    kinds = stored(rows.groupBy("anchor", "run").agg(F.count("*").alias("n"), F.first("k").alias("k"), F.first("place").alias("place")))
    again = kinds.where("n > 1").select("anchor", "run")
    whole = rows.join(again, ["anchor", "run"]).select("k", start.alias("first"), (start + length).alias("last"))

    several = kinds.groupBy("anchor").agg(F.count("*").alias("c")).where("c > 1")
    open_runs = kinds.join(several, "anchor").select(
        "k",
        F.struct(start.alias("start"), length.alias("length"), off.alias("off"), "anchor", (F.col("n") == 1).alias("single"), (F.col("c") > MANY).alias("many")).alias("r"),
    )
    listed = open_runs.groupBy("k").agg(F.collect_list("r").alias("runs"))

    def cut_out(batches: Iterable[pa.RecordBatch]) -> Iterator[pa.RecordBatch]:
        for part in textbuf.chunks(batches, "t"):
            yield _segments(part)

    text = docs.join(listed.hint("shuffle_hash"), "k").select("k", "t", "runs").mapInArrow(
        cut_out, f"bucket long, k {kind}, start long, single boolean, bytes binary"
    )

    def sort_buckets(batches: Iterable[pa.RecordBatch]) -> Iterator[pa.RecordBatch]:
        held: list[pa.RecordBatch] = []
        size = 0
        for batch in batches:
            if not batch.num_rows:
                continue
            ends = np.cumsum(textbuf.lengths(batch.column("bytes")))
            bucket = batch.column("bucket").to_numpy()
            last = held[-1].column("bucket")[-1].as_py() if held else None
            borders = [*(np.flatnonzero(bucket[1:] != bucket[:-1]) + 1).tolist(), batch.num_rows]
            if last is not None and last != bucket[0]:
                borders.insert(0, 0)
            at = 0
            for b in borders:  # a bucket may go on in the next batch, so its last rows wait
                if b < batch.num_rows and size + int(ends[b - 1] if b else 0) - int(ends[at - 1] if at else 0) >= BUCKET:
                    held.append(batch.slice(at, b - at))
                    yield _sorted_bucket(pa.Table.from_batches(held))
                    held, size, at = [], 0, b
            if at < batch.num_rows:
                held.append(batch.slice(at))
                size += int(ends[-1]) - int(ends[at - 1] if at else 0)
        if held:
            yield _sorted_bucket(pa.Table.from_batches(held))

    width = int(docs.sparkSession.conf.get("spark.sql.shuffle.partitions"))
    found = text.repartition(width, "bucket").sortWithinPartitions("bucket").mapInArrow(sort_buckets, f"k {kind}, first long, last long")
    return whole.union(found)


def removed(n: int, ranges: list[tuple[int, int]]) -> tuple[np.ndarray, int]:
    """Mask of the bytes that go, and the number of their maximal runs."""
    edge = np.zeros(n + 1, np.int32)
    if ranges:
        r = np.array(ranges, np.int64)
        np.add.at(edge, r[:, 0], 1)
        np.add.at(edge, r[:, 1] - 1 + SPAN, -1)
    gone = np.cumsum(edge)[:n] > 0
    return gone, int((gone & ~np.concatenate([[False], gone[:-1]])).sum())


def _keyed(docs: DataFrame, key: str) -> DataFrame:
    """docs with a column ROW that tells rows apart: the id where it does, else a number, written down so that it stays."""
    if docs.groupBy(F.col(key).alias("k")).count().where("count > 1 OR k IS NULL").isEmpty():
        return docs.withColumn(ROW, F.col(key))
    return cut(docs.withColumn(ROW, F.monotonically_increasing_id()))


def _ranges(keyed: DataFrame, text: str) -> DataFrame:
    """(ROW, ranges) of the rows with repeated windows."""
    inner = keyed.select(F.col(ROW).alias("k"), F.coalesce(F.col(text), F.lit("")).cast("binary").alias("t"))
    return repeated_ranges(inner).groupBy(F.col("k").alias(ROW)).agg(F.collect_list(F.struct("first", "last")).alias("_ranges"))


def dedup(docs: DataFrame, key: str = "doc_id", text: str = "text") -> DataFrame:
    """Key, n_bytes, n_removed, n_spans and kept_sha256 of every text."""
    keyed = _keyed(docs.select(F.col(key).alias("k"), F.coalesce(F.col(text), F.lit("")).cast("binary").alias("t")), "k")
    kind = docs.schema[key].dataType.simpleString()

    def work(batches: Iterable[pa.RecordBatch]) -> Iterator[pa.RecordBatch]:
        for part in textbuf.chunks(batches, "t"):
            rows = []
            for t, r in zip(part.column("t").to_pylist(), part.column("ranges").to_pylist(), strict=True):
                gone, spans = removed(len(t), [(x["first"], x["last"]) for x in r or ()])
                left = np.frombuffer(t, np.uint8)[~gone].tobytes() if r else t
                rows.append((len(t), int(gone.sum()), spans, hashlib.sha256(left).hexdigest()))
            cols = [pa.array(c) for c in zip(*rows, strict=True)]
            yield pa.RecordBatch.from_arrays([part.column("k"), *cols], [key, "n_bytes", "n_removed", "n_spans", "kept_sha256"])

    own = F.when(F.col("k").isNotNull(), F.col("_ranges")).alias("ranges")
    return keyed.join(_ranges(keyed, "t").hint("shuffle_hash"), ROW, "left").select("k", "t", own).mapInArrow(
        work, f"`{key}` {kind}, n_bytes long, n_removed long, n_spans long, kept_sha256 string"
    )


def whole_characters(gone: np.ndarray, t: bytes) -> np.ndarray:
    """The mask without characters that it covers only in part, so what is left is valid UTF-8."""
    raw = np.frombuffer(t, np.uint8)
    if not len(raw):
        return gone
    lead = np.flatnonzero((raw & 0xC0) != 0x80)
    if len(lead) == 0 or lead[0] != 0:
        return gone
    all_gone = np.logical_and.reduceat(gone, lead)
    return np.repeat(all_gone, np.diff(np.append(lead, len(raw))))


def strip(docs: DataFrame, key: str = "doc_id", text: str = "text") -> DataFrame:
    """docs with repeated strings removed from the text in whole characters; other columns as they are."""
    keyed = _keyed(docs, key)
    names = docs.columns
    own = F.when(F.col(key).isNotNull(), F.col("_ranges")).alias("_ranges")
    joined = keyed.join(_ranges(keyed, text).hint("shuffle_hash"), ROW, "left").select(*names, own)
    at = names.index(text)

    def work(batches: Iterable[pa.RecordBatch]) -> Iterator[pa.RecordBatch]:
        for part in textbuf.chunks(batches, text):
            new = []
            for t, r in zip(part.column(text).to_pylist(), part.column("_ranges").to_pylist(), strict=True):
                if t is None or not r:
                    new.append(t)
                    continue
                data = t.encode()
                gone, _ = removed(len(data), [(x["first"], x["last"]) for x in r])
                gone = whole_characters(gone, data)
                new.append(np.frombuffer(data, np.uint8)[~gone].tobytes().decode())
            cols = [part.column(c) for c in names]
            cols[at] = pa.array(new, cols[at].type)
            yield pa.RecordBatch.from_arrays(cols, names)

    return joined.mapInArrow(work, docs.schema)
