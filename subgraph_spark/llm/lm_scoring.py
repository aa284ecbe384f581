"""Language-model scoring from a log-frequency Bloom filter.

Counts of words and word pairs are quantised to levels 1 + floor(log_BASE(count)); the filter holds one item
for each n-gram and level up to its own, so a count is found by probing level after level until one is
missing. Errors are one-sided: a false positive can only raise a count, and rarely by more than one level.
The filter is cut in segments by the top bits of the n-gram's hash; a segment is built by the one task that
holds its counts and sized by its own items, so nothing is gathered but finished segments.

Probability of a word after another: weight * pair share + (1 - weight) * word share, where the weight
depends on the level of the first word's count and is fitted by leave-one-out expectation maximisation on all
training texts: the estimate needs only how often each triple of levels (first word, pair, word) occurs, which
is counted in one distributed pass and of at most (TOP_LEVEL + 1) ** 3 cells; the filter's false positives, of a
known share, are taken out of these counts. Each text begins after a start mark and ends with an end token.

What is broadcast is bounded: filters of at most ``max_filter_bytes`` (more than that is done in several
passes, one broadcast each) and exact counts of at most ``hot_words`` most frequent words. Counts of all other
words meet the texts in a shuffle join.

Defined results: a null text is empty and has its end token only; a null id counts as the id "" (held out);
with no training texts all counts are 0 and shares are those of the smoothing alone.
"""

from __future__ import annotations

import io
import math
from collections.abc import Iterable, Iterator

import numpy as np
import pyarrow as pa
from pyspark.sql import DataFrame
from pyspark.sql import functions as F

from subgraph_spark.llm import textbuf
from subgraph_spark.session import cut

U64 = np.uint64
BASE = 1.5
BITS_PER_ITEM = 10
HASHES = 4
TOP_LEVEL = 64
END, START = U64(0x5851F42D4C957F2D), U64(0x14057B7EF767814F)
SMOOTH = 0.1
FLUSH = 2_000_000
#: Text bytes looked up at once; with the filter part they are what a scoring worker holds.
LOOK = 1 << 19
#: N-grams of each length whose levels a worker remembers, and the least level worth it at first.
REMEMBERED, LEAST_LEVEL = 1 << 18, 4


def levels_of(counts: np.ndarray) -> np.ndarray:
    """Level of each count; 0 for 0."""
    c = np.maximum(counts, 1)
    return np.where(counts > 0, 1 + np.floor(np.log(c) / math.log(BASE) + 1e-9), 0).astype(np.int64)


def count_of_level(levels: np.ndarray) -> np.ndarray:
    """The middle of a level's counts; exact for small ones."""
    lo = np.ceil(BASE ** (levels - 1.0) - 1e-9)
    hi = np.maximum(lo, np.ceil(BASE ** (levels + 0.0) - 1e-9) - 1)
    return np.where(levels > 0, (lo + hi) / 2, 0.0)


def tokens(raw: np.ndarray, offsets: np.ndarray) -> tuple[np.ndarray, np.ndarray]:
    """Token hashes, an end token after each text, and where each text's tokens begin."""
    w, at = textbuf.words(raw, offsets)
    n = np.diff(at)
    begin = np.concatenate([[0], np.cumsum(n + 1)])
    out = np.empty(begin[-1], U64)
    out[begin[1:] - 1] = END
    out[np.arange(len(w)) + np.repeat(np.arange(len(n)), n)] = w
    return out, begin


def before(toks: np.ndarray, begin: np.ndarray) -> np.ndarray:
    """The token before each token, the start mark at the beginning of a text."""
    prev = np.empty_like(toks)
    prev[1:] = toks[:-1]
    prev[begin[:-1]] = START
    return prev


def pair_hash(prev: np.ndarray, tok: np.ndarray) -> np.ndarray:
    return textbuf.mix64(prev * U64(0xD1342543DE82EF95) + textbuf.mix64(tok))


# ---- counting


def _pack(order: int, hashes: list[np.ndarray], bits: int) -> Iterator[pa.RecordBatch]:
    """One row per segment: distinct hashes and their counts. Empties the list it is given."""
    h = np.concatenate(hashes)
    hashes.clear()
    h.sort()
    first = np.flatnonzero(np.concatenate([[True], h[1:] != h[:-1]]))
    c = np.diff(first, append=len(h)).astype(np.uint32)
    h = h[first]
    del first
    at = np.append(np.searchsorted(h, np.arange(1 << bits, dtype=U64) << U64(64 - bits)), len(h))
    full = np.flatnonzero(np.diff(at))
    at = np.append(at[full], len(h))
    yield pa.RecordBatch.from_arrays(
        [
            pa.array(full),
            pa.array(np.full(len(full), order, np.int32)),
            # segments follow each other in the sorted hashes, so the arrays serve as they are
            *(pa.Array.from_buffers(pa.binary(), len(full), [None, pa.py_buffer((at * x.itemsize).astype(np.int32)), pa.py_buffer(x)]) for x in (h, c)),
        ],
        ["segment", "ngram", "hashes", "counts"],
    )


def _counter(bits: int):
    def run(batches: Iterable[pa.RecordBatch]) -> Iterator[pa.RecordBatch]:
        held: dict[int, list[np.ndarray]] = {1: [], 2: []}
        size = 0
        for part in textbuf.chunks(batches, "t"):
            toks, begin = tokens(*textbuf.buffer(part.column("t")))
            held[1].append(toks)
            held[2].append(pair_hash(before(toks, begin), toks))
            size += len(toks)
            if size >= FLUSH:
                for order, hashes in held.items():
                    yield from _pack(order, hashes, bits)
                held, size = {1: [], 2: []}, 0
        if size:
            for order, hashes in held.items():
                yield from _pack(order, hashes, bits)

    return run


class Segment:
    """Bits of one filter segment."""

    def __init__(self, n_items: int):
        self.size = max(64, -(-n_items * BITS_PER_ITEM // 64) * 64)
        self.bits = np.zeros(self.size, bool)

    def add(self, ngram: int, hashes: np.ndarray, levels: np.ndarray) -> None:
        for level in range(1, int(levels.max(initial=0)) + 1):
            h = hashes[levels >= level]
            for place in probes(ngram, h, level, U64(self.size)):
                self.bits[place.astype(np.int64)] = True

    def tobytes(self) -> bytes:
        return np.packbits(self.bits, bitorder="little").tobytes()


def starts(ngram: int, h: np.ndarray, level: int) -> tuple[np.ndarray, np.ndarray]:
    """Where an item's probes start and how far they step."""
    x = textbuf.mix64(h + U64((ngram * 0x2545F4914F6CDD1D + level * 0x9E3779B97F4A7C15) & (2**64 - 1)))
    return x, (x >> U64(32)) | U64(1)


def probes(ngram: int, h: np.ndarray, level: int, size) -> Iterator[np.ndarray]:
    """Places of an item's bits in its segment."""
    x, step = starts(ngram, h, level)
    for k in range(HASHES):
        yield (x + U64(k) * step) % size


def _merged(hashes: list[bytes], counts: list[bytes]) -> tuple[np.ndarray, np.ndarray]:
    h = np.concatenate([np.frombuffer(b, U64) for b in hashes])
    c = np.concatenate([np.frombuffer(b, np.uint32) for b in counts]).astype(np.int64)
    order = np.argsort(h, kind="stable")
    h, c = h[order], c[order]
    first = np.flatnonzero(np.concatenate([[True], h[1:] != h[:-1]])) if len(h) else np.zeros(0, np.int64)
    return h[first], np.add.reduceat(c, first) if len(first) else c


def _build(table: pa.Table) -> pa.Table:
    """One segment: exact word counts and the filter of words and pairs."""
    by = {}
    kinds = table.column("ngram").to_numpy()
    for n in (1, 2):
        rows = np.flatnonzero(kinds == n)
        picked = table.take(pa.array(rows))
        by[n] = _merged(picked.column("hashes").to_pylist() or [b""], picked.column("counts").to_pylist() or [b""])
    levels = {n: levels_of(c) for n, (_, c) in by.items()}
    segment = Segment(int(sum(x.sum() for x in levels.values())))
    for n, (h, _) in by.items():
        segment.add(n, h, levels[n])
    h, c = by[1]
    return pa.table(
        {
            "segment": pa.array([table.column("segment")[0].as_py()], pa.int64()),
            "words": pa.array([len(h)], pa.int64()),
            "tokens": pa.array([int(c.sum())], pa.int64()),
            "pairs": pa.array([len(by[2][0])], pa.int64()),
            "hashes": pa.array([h.tobytes()], pa.binary()),
            "counts": pa.array([c.tobytes()], pa.binary()),
            "bits": pa.array([segment.tobytes()], pa.binary()),
        }
    )


def count(train: DataFrame, segment_bytes: int = 4 << 20) -> tuple[DataFrame, int]:
    """(segments, bits of the segment number) of texts in column t; segments follow the size of the input."""
    size = train.agg(F.sum(F.octet_length("t"))).first()[0] or 0
    bits = max(5, (size // segment_bytes).bit_length())
    packed = train.mapInArrow(_counter(bits), "segment long, ngram int, hashes binary, counts binary")
    built = packed.groupBy("segment").applyInArrow(_build, "segment long, words long, tokens long, pairs long, hashes binary, counts binary, bits binary")
    # no more files than segments, however many partitions the shuffle has
    return cut(built.coalesce(1 << bits)), bits


# ---- probing


class Seen:
    """Levels that a worker found before, of the n-grams that took most probes."""

    def __init__(self):
        self.h, self.level, self.least = np.zeros(0, U64), np.zeros(0, np.int8), LEAST_LEVEL

    def recall(self, h: np.ndarray, out: np.ndarray) -> np.ndarray:
        """Writes the levels that are known and returns where the others are."""
        if not len(self.h):
            return np.arange(len(h))
        at = np.minimum(np.searchsorted(self.h, h), len(self.h) - 1)
        known = self.h[at] == h
        out[known] = self.level[at[known]]
        return np.flatnonzero(~known)

    def add(self, h: np.ndarray, levels: np.ndarray) -> None:
        """Remembers new n-grams; if they are too many, those of the lowest levels are left to probes."""
        keep = levels >= self.least
        new, first = np.unique(h[keep], return_index=True)
        at = np.searchsorted(self.h, new)
        self.h, self.level = np.insert(self.h, at, new), np.insert(self.level, at, levels[keep][first])
        while len(self.h) > REMEMBERED:
            self.least += 1
            keep = self.level >= self.least
            self.h, self.level = self.h[keep], self.level[keep]


class Filter:
    """Segments first..first+len-1 of the filter as one bit array; parts are their bytes, or where in raw each begins and ends."""

    def __init__(self, bits: int, first: int, parts: list, raw: bytes | None = None):
        if raw is None:
            ends = np.cumsum([0, *map(len, parts)])
            raw, parts = b"".join(parts), np.stack([ends[:-1], ends[1:]], 1)
        begin, end = np.array(parts, np.int64).reshape(-1, 2).T
        self.shift = U64(64 - bits)
        self.first, self.n = first, len(begin)
        self.base = (begin * 8).astype(U64)
        self.size = np.maximum((end - begin) * 8, 1).astype(U64)
        self.empty = begin == end
        self.raw = raw or b"\0"
        self.data = np.frombuffer(self.raw, np.uint8)
        self.seen = {n: Seen() for n in (1, 2)}

    def __getstate__(self) -> dict:
        return {k: v for k, v in self.__dict__.items() if k != "data"}  # bytes are written without a copy, arrays are not

    def __setstate__(self, state: dict) -> None:
        self.__dict__ |= state | {"data": np.frombuffer(state["raw"], np.uint8)}

    def levels(self, ngram: int, h: np.ndarray, out: np.ndarray) -> None:
        """Writes the level of each n-gram whose segment is here; those remembered are not probed again."""
        seen = self.seen[ngram]
        new = seen.recall(h, out)
        found = np.full(len(new), -1, np.int64)
        self.probe(ngram, h[new], found)
        here = found >= 0
        out[new[here]] = found[here]
        seen.add(h[new], found)

    def probe(self, ngram: int, h: np.ndarray, out: np.ndarray) -> None:
        """The same by probes of the filter alone."""
        segment = (h >> self.shift).astype(np.int64) - self.first
        alive = np.flatnonzero((segment >= 0) & (segment < self.n))
        alive = alive[~self.empty[segment[alive]]]
        out[alive] = 0
        h, segment = h[alive], segment[alive]
        size, base = self.size[segment], self.base[segment]
        for level in range(1, TOP_LEVEL):
            if not len(alive):
                return
            x, step = starts(ngram, h, level)
            # what the first probe leaves has the other bits as a rule, so these are looked at together
            some = np.flatnonzero(self._bit(x, size, base))
            x, step, size, base = x[some], step[some], size[some], base[some]
            all_set = np.ones(len(some), np.uint8)
            for _ in range(1, HASHES):
                x += step
                all_set &= self._bit(x, size, base)
            kept = np.flatnonzero(all_set)
            size, base = size[kept], base[kept]
            some = some[kept]
            alive, h = alive[some], h[some]
            out[alive] = level

    def _bit(self, x: np.ndarray, size: np.ndarray, base: np.ndarray) -> np.ndarray:
        """1 where the bit is set that a probe leads to, else 0."""
        place = x % size
        place += base
        return self.data[(place >> U64(3)).view(np.int64)] >> (place & U64(7)).astype(np.uint8) & 1


def _part(segments: DataFrame, bits: int, at: int, to: int) -> Filter:
    """Segments at..to-1, read batch by batch into one place; a batch goes when it was copied, so that the driver holds the part once."""
    batches = segments.where((F.col("segment") >= at) & (F.col("segment") < to)).select("segment", "bits").toArrow().to_batches()
    raw, places = io.BytesIO(), [(0, 0)] * (to - at)
    while batches:
        batch = batches.pop()
        for s, stored in zip(batch.column("segment").to_pylist(), batch.column("bits"), strict=True):
            begin = raw.tell()
            raw.write(stored.as_buffer())
            places[s - at] = (begin, raw.tell())
        batch = stored = None
    return Filter(bits, at, places, raw.getvalue())


def filters(segments: DataFrame, bits: int, max_filter_bytes: int) -> Iterator[Filter]:
    """The filter in parts of at most max_filter_bytes, read one part at a time."""
    sizes = {r["segment"]: r["n"] for r in segments.select("segment", F.length("bits").alias("n")).collect()}
    at = 0
    while at < 1 << bits:
        to, held = at, 0
        while to < 1 << bits and (to == at or held + sizes.get(to, 0) <= max_filter_bytes):
            held += sizes.get(to, 0)
            to += 1
        yield _part(segments, bits, at, to)
        at = to


def _distinct_levels(f: Filter, ngram: int, h: np.ndarray) -> np.ndarray:
    u, back = np.unique(h, return_inverse=True)
    out = np.zeros(len(u), np.int64)
    f.levels(ngram, u, out)
    return out[back]


def share(count_: np.ndarray, total: int, distinct: int) -> np.ndarray:
    """Smoothed share of a word among all tokens."""
    return (count_ + SMOOTH) / (total + SMOOTH * (distinct + 1))


#: Share of items that are not in the filter but are found in it.
FALSE_SHARE = (1 - math.exp(-HASHES / BITS_PER_ITEM)) ** HASHES


def true_times(lv: dict[str, np.ndarray], times: np.ndarray, false: float = FALSE_SHARE) -> tuple[dict[str, np.ndarray], np.ndarray]:
    """Triples of levels with the times expected without the filter's false positives, whose share is known.

    A level is found one too high with that share, two too high with its square and so on, for each of the three
    alone. Taken as they are found, they would pass for second occurrences of pairs that occur once.
    """
    names, width = list(lv), TOP_LEVEL + 1
    cells = np.zeros((width,) * 3)
    np.add.at(cells, tuple(lv[k] for k in names), times)
    for axis in range(3):
        found = np.moveaxis(cells, axis, 0)
        spilt = np.zeros(found.shape[1:])
        for level in range(width):
            found[level] = np.maximum(0.0, found[level] / (1 - false) - spilt)
            spilt = false * (spilt + found[level])
    at = np.nonzero(cells)
    return dict(zip(names, at, strict=True)), cells[at]


def fit_weights(lv: dict[str, np.ndarray], times: np.ndarray, total: int, distinct: int, rounds: int = 20) -> np.ndarray:
    """Weight of the pair share by level of the first word: leave-one-out expectation maximisation over triples of
    levels that occur so many times."""
    c1, c2, c = (count_of_level(lv[k]) for k in ("prev", "pair", "word"))
    c2 = np.minimum(c2, c1)  # no pair occurs more often than its first word
    pair = np.clip(c2 - 1, 0, None) / np.maximum(c1 - 1, 1)
    pair = np.minimum(pair, 1)
    word = share(np.clip(c - 1, 0, None), total, distinct)
    w = np.full(TOP_LEVEL + 1, 0.1)
    for _ in range(rounds):
        mine = w[lv["prev"]] * pair
        got = mine / (mine + (1 - w[lv["prev"]]) * word)
        top = np.bincount(lv["prev"], got * times, TOP_LEVEL + 1)
        n = np.bincount(lv["prev"], times, TOP_LEVEL + 1)
        w = (top + 0.02) / (n + 1.0)
    return np.minimum(w, 0.95)


def log_share(lv: dict[str, np.ndarray], w: np.ndarray, total: int, distinct: int) -> np.ndarray:
    c1, c2, c = (count_of_level(lv[k]) for k in ("prev", "pair", "word"))
    pair = np.minimum(c2, c1) / np.maximum(c1, 1)
    k = w[lv["prev"]]
    return np.log10(k * pair + (1 - k) * share(c, total, distinct))


def cells(lv: dict[str, np.ndarray]) -> np.ndarray:
    """One number for each triple of levels."""
    width = TOP_LEVEL + 1
    return (lv["word"] * width + lv["prev"]) * width + lv["pair"]


def of_cells(cell: np.ndarray) -> dict[str, np.ndarray]:
    """The triples of levels behind their numbers."""
    width = TOP_LEVEL + 1
    return {"word": cell // width**2, "prev": cell // width % width, "pair": cell % width}


def _look_up(f: Filter, toks: np.ndarray, begin: np.ndarray, lv: dict[str, np.ndarray]) -> tuple[np.ndarray, np.ndarray]:
    """Fills in the levels of what lies in this part of the filter; the start mark counts as an end token. Returns the
    distinct tokens and where each token is among them."""
    prev = before(toks, begin)
    u, back = np.unique(toks, return_inverse=True)
    got = np.full(len(u), -1)
    f.levels(1, u, got)
    ended = np.full(1, -1)
    f.levels(1, np.array([END]), ended)
    of_prev = np.empty(len(toks), np.int64)
    of_prev[1:] = got[back][:-1]
    of_prev[begin[:-1]] = ended[0]
    u2, back2 = np.unique(pair_hash(prev, toks), return_inverse=True)
    got2 = np.full(len(u2), -1)
    f.levels(2, u2, got2)
    for name, found in (("word", got[back]), ("prev", of_prev), ("pair", got2[back2])):
        lv[name][found >= 0] = found[found >= 0]
    return u, back


def _zero(n: int) -> dict[str, np.ndarray]:
    return {k: np.zeros(n, np.int64) for k in ("word", "prev", "pair")}


def _found(part: pa.RecordBatch, n: int) -> dict[str, np.ndarray]:
    """Levels of the n tokens of the texts as far as earlier passes found them."""
    if part.column("levels").null_count == part.num_rows:
        return _zero(n)
    flat = np.frombuffer(textbuf.buffer(part.column("levels"))[0].tobytes(), np.int8).reshape(-1, 3)
    return {k: flat[:, i].astype(np.int64) for i, k in enumerate(_zero(0))}


def level_triples(state: DataFrame, last) -> tuple[dict[str, np.ndarray], np.ndarray]:
    """The triples of levels among the tokens of all texts and how often each occurs; last is the broadcast last part."""
    n_cells = (TOP_LEVEL + 1) ** 3

    def run(batches: Iterable[pa.RecordBatch]) -> Iterator[pa.RecordBatch]:
        held = np.zeros(n_cells, np.int64)
        for part in textbuf.chunks(batches, "t", LOOK):
            toks, begin = tokens(*textbuf.buffer(part.column("t")))
            lv = _found(part, len(toks))
            _look_up(last.value, toks, begin, lv)
            held += np.bincount(cells(lv), minlength=n_cells)
        cell = np.flatnonzero(held)
        yield pa.RecordBatch.from_arrays([pa.array(cell), pa.array(held[cell])], ["cell", "n"])

    rows = state.select("t", "levels").mapInArrow(run, "cell long, n long").groupBy("cell").agg(F.sum("n").alias("n")).orderBy("cell").collect()
    cell, n = (np.array([r[c] for r in rows], np.int64) for c in ("cell", "n"))
    return of_cells(cell), n


# ---- exact counts


def _exact_rows(batches: Iterable[pa.RecordBatch]) -> Iterator[pa.RecordBatch]:
    for b in batches:
        for h, c in zip(b.column("hashes").to_pylist(), b.column("counts").to_pylist(), strict=True):
            yield pa.RecordBatch.from_arrays([pa.array(np.frombuffer(h, np.int64)), pa.array(np.frombuffer(c, np.int64))], ["h", "c"])


def _hot(segments: DataFrame, most: int) -> tuple[np.ndarray, np.ndarray]:
    """Hashes (sorted) and counts of the most frequent words: all above a count that at most ``most`` words pass."""

    def histogram(batches: Iterable[pa.RecordBatch]) -> Iterator[pa.RecordBatch]:
        for b in batches:
            for c in b.column("counts").to_pylist():
                v, n = np.unique(levels_of(np.frombuffer(c, np.int64)), return_counts=True)
                yield pa.RecordBatch.from_arrays([pa.array(v), pa.array(n.astype(np.int64))], ["v", "n"])

    rows = segments.select("counts").mapInArrow(histogram, "v long, n long").groupBy("v").agg(F.sum("n").alias("n")).collect()
    least, held = TOP_LEVEL + 1, 0
    for v, n in sorted(((r["v"], r["n"]) for r in rows), reverse=True):
        if held + n > most:
            break
        least, held = v, held + n

    def pick(batches: Iterable[pa.RecordBatch]) -> Iterator[pa.RecordBatch]:
        for b in batches:
            for h, c in zip(b.column("hashes").to_pylist(), b.column("counts").to_pylist(), strict=True):
                c = np.frombuffer(c, np.int64)
                keep = levels_of(c) >= least
                yield pa.RecordBatch.from_arrays([pa.array([np.frombuffer(h, U64)[keep].tobytes()], pa.binary()), pa.array([c[keep].tobytes()], pa.binary())], ["h", "c"])

    found = segments.select("hashes", "counts").mapInArrow(pick, "h binary, c binary").collect()
    h = np.concatenate([np.zeros(0, U64), *(np.frombuffer(r["h"], U64) for r in found)])
    c = np.concatenate([np.zeros(0, np.int64), *(np.frombuffer(r["c"], np.int64) for r in found)])
    order = np.argsort(h)
    return h[order], c[order]


# ---- scoring


def score(docs: DataFrame, key: str = "doc_id", text: str = "text", held_mod: int = 10, max_filter_bytes: int = 128 << 20, hot_words: int = 1 << 20) -> DataFrame:
    """Key, held_out, n_tokens, n_known, train_tokens, base_score and score of every text."""
    spark = docs.sparkSession
    kind = docs.schema[key].dataType.simpleString()
    held = F.crc32(F.coalesce(F.col(key).cast("string"), F.lit("")).cast("binary")) % held_mod == 0
    rows = docs.select(F.col(key).alias("k"), held.alias("held"), F.coalesce(F.col(text), F.lit("")).alias("t"))
    segments, bits = count(rows.where(~F.col("held")).select("t"))
    total, distinct = segments.agg(F.coalesce(F.sum("tokens"), F.lit(0)), F.coalesce(F.sum("words"), F.lit(0))).first()

    # with more parts than one, levels found so far travel with the texts from pass to pass
    def look(shared):
        def run(batches: Iterable[pa.RecordBatch]) -> Iterator[pa.RecordBatch]:
            for part in textbuf.chunks(batches, "t", LOOK):
                toks, begin = tokens(*textbuf.buffer(part.column("t")))
                lv = _found(part, len(toks))
                _look_up(shared.value, toks, begin, lv)
                flat = np.stack(list(lv.values()), 1).astype(np.int8)
                levels = pa.array([flat[a:b].tobytes() for a, b in zip(begin[:-1], begin[1:], strict=True)], pa.binary())
                yield pa.RecordBatch.from_arrays([*(part.column(n) for n in ("k", "held", "t")), levels], ["k", "held", "t", "levels"])

        return run

    state, last = rows.withColumn("levels", F.lit(None).cast("binary")), None
    for part in filters(segments, bits, max_filter_bytes):
        if last is not None:  # one part is held at a time: what it found is written down before the next comes
            state = cut(state.mapInArrow(look(last), f"k {kind}, held boolean, t string, levels binary"))
            last.unpersist()
        last = spark.sparkContext.broadcast(part)
        del part
    hot = spark.sparkContext.broadcast(_hot(segments, hot_words))
    triples, times = level_triples(state.where(~F.col("held")), last)
    w = fit_weights(*true_times(triples, times), total, distinct) if len(times) else np.full(TOP_LEVEL + 1, 0.1)

    def finish(batches: Iterable[pa.RecordBatch]) -> Iterator[pa.RecordBatch]:
        hot_h, hot_c = hot.value
        log_of_cell = log_share(of_cells(np.arange((TOP_LEVEL + 1) ** 3)), w, total, distinct)
        for part in textbuf.chunks(batches, "t", LOOK):
            toks, begin = tokens(*textbuf.buffer(part.column("t")))
            lv = _found(part, len(toks))
            u, back = _look_up(last.value, toks, begin, lv)
            model = np.add.reduceat(log_of_cell[cells(lv)], begin[:-1])
            at = np.minimum(np.searchsorted(hot_h, u), max(0, len(hot_h) - 1))
            known = hot_h[at] == u if len(hot_h) else np.zeros(len(u), bool)
            c = np.where(known, hot_c[at], 0) if len(hot_h) else np.zeros(len(u), np.int64)
            logs = np.where(known, np.log10(share(c, total, distinct)), 0.0)[back]
            known = known[back]
            doc = np.repeat(np.arange(part.num_rows), np.diff(begin))
            rest, rest_doc = toks[~known], doc[~known]
            order = np.lexsort((rest, rest_doc))
            rest, rest_doc = rest[order], rest_doc[order]
            first = np.flatnonzero(np.concatenate([[True], (rest[1:] != rest[:-1]) | (rest_doc[1:] != rest_doc[:-1])])) if len(rest) else np.zeros(0, np.int64)
            many = np.diff(np.append(first, len(rest)))
            # a row per text, then a row per word of it that is not broadcast; a text's own row never meets a count
            d = np.concatenate([np.arange(part.num_rows), rest_doc[first]])
            h = np.concatenate([textbuf.mix64(begin[:-1].astype(U64)), rest[first]]).view(np.int64)
            n, own = len(first), part.num_rows
            pad = np.zeros(n)
            cols = [
                part.column("k").take(pa.array(d)),
                part.column("held").take(pa.array(d)),
                pa.array(h),
                pa.array(np.concatenate([np.zeros(own, np.int64), many])),
                pa.array(np.concatenate([np.diff(begin), pad.astype(np.int64)])),
                pa.array(np.concatenate([np.add.reduceat(known.astype(np.int64), begin[:-1]), pad.astype(np.int64)])),
                pa.array(np.concatenate([np.add.reduceat(logs, begin[:-1]), pad])),
                pa.array(np.concatenate([model, pad])),
                pa.array(part.column("row").to_numpy()[d]),
            ]
            yield pa.RecordBatch.from_arrays(cols, ["k", "held", "h", "m", "n", "known", "base", "model", "row"])

    # rows are numbered, so that repeated ids stay apart
    numbered = state.withColumn("row", F.monotonically_increasing_id())
    flat = numbered.mapInArrow(finish, f"k {kind}, held boolean, h long, m long, n long, known long, base double, model double, row long")
    exact = segments.select("hashes", "counts").mapInArrow(_exact_rows, "h long, c long")
    rare = exact.where(F.col("c") > 0)
    met = flat.join(rare, "h", "left")
    c = F.coalesce("c", F.lit(0))
    by_word = F.when(F.col("m") > 0, F.col("m") * F.log10((c + SMOOTH) / F.lit(float(total + SMOOTH * (distinct + 1))))).otherwise(0.0)
    out = met.groupBy("k", "held", "row").agg(
        F.sum("n").alias("n_tokens"),
        (F.sum("known") + F.sum(F.when(c > 0, F.col("m")).otherwise(0))).alias("n_known"),
        (F.sum("base") + F.sum(by_word)).alias("base_score"),
        F.sum("model").alias("score"),
    )
    return out.select(F.col("k").alias(key), F.col("held").alias("held_out"), "n_tokens", "n_known", F.lit(int(total)).cast("long").alias("train_tokens"), "base_score", "score")
