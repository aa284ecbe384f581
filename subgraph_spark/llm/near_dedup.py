"""MinHash near-duplicates by an inverted join on signature coordinates.

Every text has a set of 5-word shingles and a signature of ``M`` minima. Texts with equal sets form a class
with one representative. Representatives are posted under each (coordinate, value) pair. Two sets of
similarity 0.75 agree in fewer than ``MATCHES`` coordinates with probability 2.5e-8, so a pair must collide
that often:

* values held by one representative cannot collide and are skipped; a representative with fewer than
  ``MATCHES`` shared values has no partner at all;
* of its s shared values, rarest first, only the first s - MATCHES + 1 are posted (the prefix filter on
  signatures), so frequent values are rarely posted;
* each value has one pivot, the holder whose values are the most frequent; every representative is compared
  with the pivot it meets most often, so a group of near copies costs one comparison per member;
* members of a pivot's group are seen as differences from a reference set: the pivot's, with all differences
  that most of the group shares taken over. If two members share no difference, their similarity follows
  from the numbers of shingles they lack and add, and each of them is then also similar to the member with
  the fewest (see ``weights``). So everyone is compared with that member, and only members that share enough
  of their rarest differences and are still in different components are candidates (``shared_differences``);
* members of different groups are candidates if they share a posted value, are in different components so
  far, have a size ratio that allows a link, and collide often enough.

Every candidate is confirmed on the full shingle sets with integers. Components come from min-label star
contraction in DataFrame rounds; nothing of data size reaches the driver.

Defined results: texts without words have an empty set, a component of their own and are kept; equal texts
share a component; a null id is linked to nothing that has one and is kept; an empty table gives no rows.
"""

from __future__ import annotations

import hashlib
from collections.abc import Iterable, Iterator

import numpy as np
import pyarrow as pa
from pyspark.sql import Column, DataFrame
from pyspark.sql import functions as F

from subgraph_spark.llm import textbuf
from subgraph_spark.session import discard, shuffle_width, stored

SPAN = 5
M = 64
MATCHES = 28
PERCENT = 75
#: Edges that one task may hold to end a search for components.
LOCAL_EDGES = 1 << 20
#: Links or roots in a stored file.
FILE_ROWS = 1 << 20
U64 = np.uint64
_MIX = textbuf.mix64(np.arange(1, SPAN + 1, dtype=U64) * U64(0xA24BAED4963EE407)) | U64(1)
_COORD = textbuf.mix64(np.arange(1, M + 1, dtype=U64) * U64(0x9FB21C651E98DF25)) | U64(1)


def shingles(raw: np.ndarray, offsets: np.ndarray) -> tuple[np.ndarray, np.ndarray]:
    """Hashes of all shingles and how many stand before each document; repeats included."""
    w, at = textbuf.words(raw, offsets)
    n = np.diff(at)
    most = len(w)
    acc = np.zeros(max(0, most - SPAN + 1), U64)
    for k in range(SPAN):
        acc += w[k : k + len(acc)] * _MIX[k]
    count = np.where(n >= SPAN, n - SPAN + 1, (n > 0).astype(np.int64))
    before = np.concatenate([[0], np.cumsum(count)])
    doc = np.repeat(np.arange(len(n)), count)
    start = at[:-1][doc] + np.arange(len(doc)) - before[:-1][doc]
    out = np.zeros(len(doc), U64)
    full = n[doc] >= SPAN
    out[full] = acc[start[full]]
    for i in np.flatnonzero(~full):  # fewer words than a shingle has: the whole sequence
        a, k = start[i], n[doc[i]]
        out[i] = (w[a : a + k] * _MIX[:k]).sum(dtype=U64) + U64(k)
    return textbuf.mix64(out), before


def distinct_sets(raw: np.ndarray, offsets: np.ndarray) -> list[np.ndarray]:
    """Sorted distinct shingle hashes of each document."""
    h, before = shingles(raw, offsets)
    return [np.unique(h[a:b]) for a, b in zip(before[:-1], before[1:], strict=True)]


def signatures(sets: list[np.ndarray]) -> np.ndarray:
    """(documents, M) minima as unsigned 32-bit values; rows of empty sets are zero."""
    out = np.zeros((len(sets), M), np.uint32)
    full = [i for i, s in enumerate(sets) if len(s)]
    if full:
        h = np.concatenate([sets[i] for i in full])
        starts = np.cumsum([0, *(len(sets[i]) for i in full[:-1])])
        for j in range(M):
            out[full, j] = (np.minimum.reduceat(h * _COORD[j], starts) >> U64(32)).astype(np.uint32)
    return out


def sketch(docs: DataFrame, key: str, text: str) -> DataFrame:
    """Key, n (set size), digest (of the sorted set) and sig (M x 4 bytes) of every text."""
    kind = docs.schema[key].dataType.simpleString()

    def run(batches: Iterable[pa.RecordBatch]) -> Iterator[pa.RecordBatch]:
        for part in textbuf.chunks(batches, "t"):
            sets = distinct_sets(*textbuf.buffer(part.column("t")))
            sig = signatures(sets)
            cols = [
                part.column("k"),
                pa.array([len(s) for s in sets], pa.int64()),
                pa.array([hashlib.blake2b(s.tobytes(), digest_size=16).digest() for s in sets], pa.binary()),
                pa.array([r.tobytes() if len(s) else None for r, s in zip(sig, sets, strict=True)], pa.binary()),
            ]
            yield pa.RecordBatch.from_arrays(cols, ["k", "n", "digest", "sig"])

    return docs.select(F.col(key).alias("k"), F.col(text).alias("t")).mapInArrow(run, f"k {kind}, n long, digest binary, sig binary")


def post(reps: DataFrame) -> DataFrame:
    """(key, k): a row for each representative and coordinate."""
    kind = reps.schema["k"].dataType.simpleString()
    high = np.arange(M, dtype=np.int64) << 32

    def run(batches: Iterable[pa.RecordBatch]) -> Iterator[pa.RecordBatch]:
        for b in batches:
            for at in range(0, b.num_rows, 4096):
                part = b.slice(at, 4096)
                raw, _ = textbuf.buffer(part.column("sig"))
                v = np.frombuffer(raw.tobytes(), np.uint32).reshape(-1, M).astype(np.int64) | high
                rows = pa.array(np.repeat(np.arange(part.num_rows), M))
                yield pa.RecordBatch.from_arrays([pa.array(v.ravel()), part.column("k").take(rows)], ["key", "k"])

    return reps.select("k", "sig").mapInArrow(run, f"key long, k {kind}")


def shared_values(postings: DataFrame, matches: int = MATCHES) -> DataFrame:
    """(k, held): shared values (c, key) of each representative, rarest first, where they are enough for a partner."""
    shared = postings.groupBy("key").agg(F.count("*").alias("c")).where("c > 1")
    held = postings.join(shared, "key").groupBy("k").agg(F.sort_array(F.collect_list(F.struct("c", "key"))).alias("held"))
    return held.where(F.size("held") >= matches)


def prefixes(held: DataFrame, matches: int = MATCHES) -> DataFrame:
    """(k, key): the values under which the prefix filter posts each representative."""
    return held.select("k", F.explode(F.slice("held", F.lit(1), F.size("held") - F.lit(matches - 1))).alias("p")).select("k", "p.key")


def pivots(held: DataFrame) -> DataFrame:
    """(a, b): each representative b with the pivot a that it meets under most of its values."""
    score = F.aggregate("held", F.lit(0).cast("long"), lambda s, x: s + x["c"])
    full = held.select("k", score.alias("score"), F.explode("held").alias("p")).select("k", "score", "p.key")
    top = full.groupBy("key").agg(F.max(F.struct("score", "k")).alias("top")).select("key", F.col("top.k").alias("a"))
    met = full.join(top, "key").where("a <> k").groupBy("k", "a").agg(F.count("*").alias("c"))
    return met.groupBy("k").agg(F.max(F.struct("c", "a")).alias("best")).select(F.col("best.a").alias("a"), F.col("k").alias("b"))


def sets_of(docs: DataFrame, key: str, text: str) -> DataFrame:
    """Key and the sorted distinct shingle hashes (binary) of every text."""
    kind = docs.schema[key].dataType.simpleString()

    def run(batches: Iterable[pa.RecordBatch]) -> Iterator[pa.RecordBatch]:
        for part in textbuf.chunks(batches, "t"):
            sets = distinct_sets(*textbuf.buffer(part.column("t")))
            yield pa.RecordBatch.from_arrays([part.column("k"), pa.array([s.tobytes() for s in sets], pa.binary())], ["k", "set"])

    return docs.select(F.col(key).alias("k"), F.col(text).alias("t")).mapInArrow(run, f"k {kind}, set binary")


def confirm(pairs: DataFrame, sets: DataFrame, percent: int = PERCENT) -> DataFrame:
    """The pairs (a, b) whose full sets are similar enough: 100 * intersection >= percent * union."""
    kind = pairs.schema["a"].dataType.simpleString()
    both = pairs.join(sets.select(F.col("k").alias("a"), F.col("set").alias("x")), "a")
    both = both.join(sets.select(F.col("k").alias("b"), F.col("set").alias("y")), "b")

    def run(batches: Iterable[pa.RecordBatch]) -> Iterator[pa.RecordBatch]:
        for part in textbuf.chunks(batches, "x"):
            keep = []
            for x, y in zip(part.column("x"), part.column("y"), strict=True):
                p, q = np.frombuffer(x.as_buffer(), U64), np.frombuffer(y.as_buffer(), U64)
                inter = len(np.intersect1d(p, q, assume_unique=True))
                keep.append(100 * inter >= percent * (len(p) + len(q) - inter))
            yield part.select(["a", "b"]).filter(pa.array(keep, pa.bool_()))

    return both.select("a", "b", "x", "y").mapInArrow(run, f"a {kind}, b {kind}")


def compare(pairs: DataFrame, sets: DataFrame, percent: int = PERCENT) -> DataFrame:
    """(a, b, size, linked, diffs): the same test for each pair, a's set size, and b's differences from a.

    A difference is a shingle hash whose lowest bit tells whether b adds it (1) or lacks it (0).
    """
    kind = pairs.schema["a"].dataType.simpleString()
    both = pairs.join(sets.select(F.col("k").alias("a"), F.col("set").alias("x")), "a")
    both = both.join(sets.select(F.col("k").alias("b"), F.col("set").alias("y")), "b")
    one = U64(1)

    def run(batches: Iterable[pa.RecordBatch]) -> Iterator[pa.RecordBatch]:
        for part in textbuf.chunks(batches, "x"):
            size, linked, diffs = [], [], []
            for x, y in zip(part.column("x"), part.column("y"), strict=True):
                p, q = np.frombuffer(x.as_buffer(), U64), np.frombuffer(y.as_buffer(), U64)
                gone, new = np.setdiff1d(p, q, assume_unique=True), np.setdiff1d(q, p, assume_unique=True)
                size.append(len(p))
                linked.append(100 * (len(p) - len(gone)) >= percent * (len(p) + len(new)))
                diffs.append(np.concatenate([gone & ~one, new | one]).view(np.int64))
            cols = [part.column("a"), part.column("b"), pa.array(size, pa.int64()), pa.array(linked, pa.bool_()), pa.array(diffs, pa.list_(pa.int64()))]
            yield pa.RecordBatch.from_arrays(cols, ["a", "b", "size", "linked", "diffs"])

    return both.select("a", "b", "x", "y").mapInArrow(run, f"a {kind}, b {kind}, size long, linked boolean, diffs array<long>")


def heavy(compared: DataFrame, unit: int) -> DataFrame:
    """(pivot, _parts): pivots of more than ``unit`` members, at most (all members) / unit of them."""
    own = compared.groupBy(F.col("a").alias("pivot")).agg(F.count("*").alias("n")).where(F.col("n") > unit)
    return own.select("pivot", F.ceil(F.col("n") / unit).cast("int").alias("_parts"))


def attach(rows: DataFrame, facts: DataFrame, hot: DataFrame, spread: str) -> DataFrame:
    """Join facts, one row per pivot, to many rows per pivot.

    A hot pivot is dealt over several keys by a hash of ``spread``, and its facts are repeated for each. The list
    of hot ones is short by its definition and is broadcast.
    """
    parts = F.coalesce("_parts", F.lit(1))
    left = rows.join(F.broadcast(hot), "pivot", "left").withColumn("_part", F.pmod(F.xxhash64(spread), parts).cast("int")).drop("_parts")
    right = facts.join(F.broadcast(hot), "pivot", "left").withColumn("_part", F.explode(F.sequence(F.lit(0), parts - 1))).drop("_parts")
    return left.join(right, ["pivot", "_part"]).drop("_part")


def weights(compared: DataFrame, hot: DataFrame, percent: int = PERCENT) -> DataFrame:
    """(pivot, k, p, d, w): members of each group, the pivot included, with differences from the group's reference.

    With p the reference's size, r shingles lacked and a added, members x and y without a common difference have
    an intersection of p - r(x) - r(y) and a union of p + a(x) + a(y). They are linked if and only if
    w(x) + w(y) <= (100 - percent) * p for w = 100 * r + percent * a. A common difference only helps. So if x and
    y are linked without one, both are linked to the member of least w.
    """
    own = compared.groupBy(F.col("a").alias("pivot")).agg(F.count("*").alias("members"), F.max("size").alias("size"))
    rows = compared.select(F.col("a").alias("pivot"), F.col("b").alias("k"), "diffs")
    counts = rows.select("pivot", F.explode("diffs").alias("d")).groupBy("pivot", "d").agg(F.count("*").alias("c"))
    usual = attach(counts.where("c > 1"), own, hot, "d").where("2 * c > members + 1")
    # each is held by most members, so there are at most twice as many as a member has differences on average
    usual = usual.groupBy("pivot").agg(F.collect_list("d").alias("usual"))
    none = F.array().cast("array<bigint>")
    facts = own.join(usual, "pivot", "left").withColumn("usual", F.coalesce("usual", none))
    all_ = rows.union(own.select("pivot", F.col("pivot").alias("k"), none.alias("diffs")))
    moved = attach(all_, facts, hot, "k")
    plus = F.size(F.filter("usual", lambda d: d.bitwiseAND(F.lit(1).cast("long")) == 1))
    p = F.col("size") + 2 * plus - F.size("usual")
    # a difference taken over is none any more; a member without it has the opposite one
    mine = F.array_except("diffs", "usual")
    flipped = F.transform(F.array_except("usual", "diffs"), lambda d: d.bitwiseXOR(F.lit(1).cast("long")))
    out = moved.select("pivot", "k", p.alias("p"), F.concat(mine, flipped).alias("d"))
    added = F.size(F.filter("d", lambda d: d.bitwiseAND(F.lit(1).cast("long")) == 1))
    return out.withColumn("w", 100 * (F.size("d") - added) + percent * added)


def shared_differences(members: DataFrame, percent: int = PERCENT) -> DataFrame:
    """(pivot, d, k, root, w, p, nd, far, both): the differences under which members look for partners.

    With s common differences members x and y are linked if and only if
    (100 + percent) * s >= w(x) + w(y) - (100 - percent) * p. A member is far if it is not linked to the one of
    ``least`` weight by weights alone; of two members in different components one is far. So a far x needs
    w(x) + least - (100 - percent) * p, whoever y is, and any y needs more than w(y) - least, as its partner is far.
    By the prefix filter only the rarest of a member's shared differences are posted: ``both`` marks those that
    remain under the second bound, which for members that add as much as they lack leaves at most half of all.
    """
    keys = ["pivot", "k", "root", "w", "p", "nd", "least"]
    flat = members.select(*keys[:5], F.size("d").alias("nd"), "least", F.explode("d").alias("d"))
    count = flat.groupBy("pivot", "d").agg(F.count("*").alias("c")).where("c > 1")
    held = flat.join(count, ["pivot", "d"]).groupBy(*keys).agg(F.sort_array(F.collect_list(F.struct("c", "d"))).alias("held"))
    beyond = F.col("w") + F.col("least") - (100 - percent) * F.col("p")
    common = float(100 + percent)
    any_ = F.floor((F.col("w") - F.col("least")) / F.lit(common)) + 1
    far_ = F.greatest(F.lit(1), F.ceil(beyond / F.lit(common)))
    rows = held.withColumn("far", beyond > 0).withColumn("strict", F.greatest(any_, far_).cast("int"))
    rows = rows.withColumn("need", F.when(F.col("far"), far_).otherwise(any_).cast("int")).where(F.size("held") >= F.col("need"))
    posted = F.posexplode(F.slice("held", F.lit(1), F.size("held") - F.col("need") + 1)).alias("at", "h")
    both = (F.col("at") <= F.size("held") - F.col("strict")).alias("both")
    rows = rows.select("pivot", "k", "root", "w", "p", "nd", "far", "strict", "held", posted)
    return rows.select("pivot", "h.d", "k", "root", "w", "p", "nd", "far", both)


def collide(pairs: DataFrame, reps: DataFrame, matches: int = MATCHES) -> DataFrame:
    """The pairs (a, b) whose signatures agree in enough coordinates."""
    kind = pairs.schema["a"].dataType.simpleString()
    both = pairs.join(reps.select(F.col("k").alias("a"), F.col("sig").alias("x")), "a").join(reps.select(F.col("k").alias("b"), F.col("sig").alias("y")), "b")

    def run(batches: Iterable[pa.RecordBatch]) -> Iterator[pa.RecordBatch]:
        for b in batches:
            for part in (b.slice(i, 8192) for i in range(0, b.num_rows, 8192)):
                x, y = (np.frombuffer(textbuf.buffer(part.column(c))[0].tobytes(), np.uint32).reshape(-1, M) for c in "xy")
                yield part.select(["a", "b"]).filter(pa.array((x == y).sum(1) >= matches))

    return both.select("a", "b", "x", "y").mapInArrow(run, f"a {kind}, b {kind}")


def forest(pairs: Iterable[tuple[np.ndarray, np.ndarray]]) -> tuple[np.ndarray, np.ndarray]:
    """(id, smallest id of its component) of the ids in some edges, by minima and pointer jumps."""
    u, v = (np.concatenate(x) for x in zip(*pairs, strict=True))
    ids, code = np.unique(np.concatenate([u, v]), return_inverse=True)
    x, y = code[: len(u)], code[len(u) :]
    low = np.arange(len(ids))
    while True:
        was = low.copy()
        np.minimum.at(low, low[x], was[y])
        np.minimum.at(low, low[y], was[x])
        while not np.array_equal(low, low[low]):
            low = low[low]
        if np.array_equal(low[x], low[y]):
            return ids, ids[low]


def components(links: DataFrame, local: int = LOCAL_EDGES) -> DataFrame:
    """(k, root) for every linked k: the smallest id reachable over the links (a, b).

    Rounds of min-label star contraction. As soon as no more than ``local`` edges are left, one task ends the work.
    """
    kind = links.schema["a"].dataType.simpleString()
    edges = links.where("a <> b").select(F.greatest("a", "b").alias("u"), F.least("a", "b").alias("v"))

    def run(batches: Iterable[pa.RecordBatch]) -> Iterator[pa.RecordBatch]:
        pairs = [tuple(b.column(c).to_numpy(zero_copy_only=False) for c in "uv") for b in batches if b.num_rows]
        if pairs:
            ids, low = forest(pairs)
            yield pa.RecordBatch.from_arrays([pa.array(ids), pa.array(low)], ["k", "root"])

    was = None
    while True:
        n, total = edges.agg(F.count("*"), F.sum(F.xxhash64("u", "v").cast("decimal(38,0)"))).first()
        if n <= local:
            return edges.coalesce(1).mapInArrow(run, f"k {kind}, root {kind}")
        if (n, total) == was:
            return edges.select(F.col("u").alias("k"), F.col("v").alias("root"))
        was = (n, total)
        both = edges.union(edges.select(F.col("v").alias("u"), F.col("u").alias("v")))
        low = both.groupBy("u").agg(F.min("v").alias("m")).select("u", F.least("u", "m").alias("m"))
        large = both.where("v > u").join(low, "u").select(F.col("v").alias("u"), F.col("m").alias("v")).distinct()
        low = large.groupBy("u").agg(F.min("v").alias("m"))
        small = large.join(low, "u").where("v <> m").select(F.col("v").alias("u"), F.col("m").alias("v"))
        done, edges = edges, stored(small.union(low.select("u", F.col("m").alias("v"))).distinct())
        discard(done)


def labels(reps: DataFrame, links: DataFrame) -> DataFrame:
    """(k, root) for every representative, itself where it has no link."""
    return reps.join(components(links), "k", "left").select("k", F.coalesce("root", "k").alias("root"))


def classes(docs: DataFrame, key: str = "doc_id", text: str = "text", matches: int = MATCHES, percent: int = PERCENT, unique: bool = False) -> DataFrame:
    """Key, n_shingles, component_id and kept of every row; ``unique`` says that keys are known not to repeat."""
    table = stored(sketch(docs, key, text))
    filled = table.where("n > 0 AND k IS NOT NULL")
    if not unique and not filled.groupBy("k").count().where("count > 1").isEmpty():
        # ids do not tell rows apart: the rows are numbered, and written down so that the numbers stay
        discard(table)
        numbered = stored(docs.select(F.col(key).alias("_id"), F.col(text).alias("_text"), F.monotonically_increasing_id().alias("_row")))
        of_row = classes(numbered.select("_row", F.when(F.col("_id").isNotNull(), F.col("_text")).alias("_text")), "_row", "_text", matches, percent, True)
        sizes = sketch(numbered.where("_id IS NULL"), "_row", "_text").select(F.col("k").alias("_row"), "n")
        of_row = of_row.join(numbered.select("_row", "_id"), "_row").join(sizes, "_row", "left")
        least = of_row.groupBy("component_id").agg(F.min("_id").alias("c"))
        out = of_row.join(least, "component_id").select(F.col("_id").alias(key), F.coalesce("n", "n_shingles").alias("n_shingles"), F.col("c").alias("component_id"))
        return out.withColumn("kept", F.col(key).eqNullSafe(F.col("component_id")))
    groups = filled.groupBy("digest").agg(F.min("k").alias("k"))
    reps = stored(filled.join(groups.select("k"), "k", "left_semi"))
    held = stored(shared_values(post(reps), matches))
    suspects = held.select("k")
    sets = stored(sets_of(docs.select(F.col(key).alias("k"), F.col(text).alias("t")).join(suspects, "k", "left_semi"), "k", "t"))

    # links and roots are a few numbers for each suspect: a file holds a million of them
    files = 1 + held.count() // FILE_ROWS

    # everyone against its pivot, then against the member of its group with the least weight
    compared = stored(compare(pivots(held), sets, percent))
    unit = max(64, compared.count() // (4 * shuffle_width(docs.sparkSession)))
    hot = stored(heavy(compared, unit), 1)
    group = stored(weights(compared, hot, percent))
    facts = group.groupBy("pivot").agg(F.min(F.struct("w", "k")).getField("k").alias("a"))
    again = attach(group.select("pivot", F.col("k").alias("b")), facts.where("a <> pivot"), hot, "b").where("a <> b").select("a", "b")
    links = stored(compared.where("linked").select("a", "b").union(confirm(again, sets, percent)), files)
    root = stored(labels(suspects, links), files)

    # those not in their centre's component may be a cluster of their own: they choose pivots among themselves
    members = group.join(root, "k")
    facts = members.groupBy("pivot").agg(F.min(F.struct("w", "k", "root")).getField("root").alias("of_centre"))
    left = attach(members.select("pivot", "k", "root"), facts, hot, "k").where("root <> of_centre").select("k").distinct()
    more = stored(links.union(confirm(pivots(held.join(left, "k", "left_semi")), sets, percent)), files)
    was, root = root, stored(labels(suspects, more), files)
    discard(links, was)

    # within a group: a shared difference
    members = group.join(root, "k")
    facts = members.groupBy("pivot").agg(F.min("w").alias("least"), F.min("root").alias("lo"), F.max("root").alias("hi"))
    told = shared_differences(attach(members, facts.where("lo <> hi"), hot, "k"), percent)
    mixed = told.groupBy("pivot", "d").agg(F.min("root").alias("lo"), F.max("root").alias("hi"), F.max("far").alias("far")).where("lo <> hi AND far")
    told = stored(told.join(mixed.select("pivot", "d"), ["pivot", "d"], "left_semi"))
    same = (F.col("x.pivot") == F.col("y.pivot")) & (F.col("x.d") == F.col("y.d")) & (F.col("x.root") != F.col("y.root"))
    far = F.col("x.far") & F.col("y.both") & (~F.col("y.far") | (F.col("x.both") & (F.col("x.k") < F.col("y.k"))))
    enough = F.col("x.w") + F.col("y.w") - (100 - percent) * F.col("x.p") <= (100 + percent) * F.least("x.nd", "y.nd")
    inner = told.alias("x").join(told.alias("y"), same & far & enough).select(F.least("x.k", "y.k").alias("a"), F.greatest("x.k", "y.k").alias("b"))

    # across groups: a shared posted value
    side = reps.select("k", "n").join(root, "k")
    ratio = 100 * F.least("x.n", "y.n") >= percent * F.greatest("x.n", "y.n")
    own = compared.select(F.col("b").alias("k"), F.col("a").alias("pivot"))
    marked = prefixes(held, matches).join(side, "k").join(own, "k", "left").withColumn("pivot", F.coalesce("pivot", "k"))
    mixed = marked.groupBy("key").agg(F.min("root").alias("lo"), F.max("root").alias("hi"), F.min("pivot").alias("p"), F.max("pivot").alias("q")).where("lo <> hi AND p <> q").select("key")
    marked = marked.join(mixed, "key", "left_semi")
    other = (F.col("x.key") == F.col("y.key")) & (F.col("x.k") < F.col("y.k")) & (F.col("x.root") != F.col("y.root")) & (F.col("x.pivot") != F.col("y.pivot"))
    outer = marked.alias("x").join(marked.alias("y"), other & ratio).select(F.col("x.k").alias("a"), F.col("y.k").alias("b"))
    tried = collide(inner.union(outer).distinct(), reps, matches)
    links = stored(more.union(confirm(tried, sets, percent)), files)
    was, root = root, stored(labels(suspects, links), files)
    discard(held, sets, compared, hot, group, told, more, links, was)

    of_class = groups.join(root, "k", "left").select("digest", F.coalesce("root", "k").alias("root"))
    out = table.withColumn("digest", F.when(F.col("n") > 0, F.col("digest"))).join(of_class, "digest", "left")
    component = F.when(F.col("k").isNotNull(), F.coalesce("root", "k"))
    return out.select(F.col("k").alias(key), F.col("n").alias("n_shingles"), component.alias("component_id")).withColumn(
        "kept", F.col(key).eqNullSafe(F.col("component_id"))
    )


#: The same result for DuckDB: all pairs that share a shingle, then reachability.
SQL = r"""
WITH RECURSIVE w AS (
  SELECT doc_id, regexp_extract_all(translate(coalesce(text, ''), 'ABCDEFGHIJKLMNOPQRSTUVWXYZ', 'abcdefghijklmnopqrstuvwxyz'),
                                    '[^\x20\x09-\x0D]+') AS w FROM documents
), s AS (
  SELECT DISTINCT doc_id, CASE WHEN len(w) < 5 THEN md5(array_to_string(w, ' ')) ELSE md5(array_to_string(w[i:i+4], ' ')) END AS g
  FROM w, LATERAL (SELECT unnest(range(1, greatest(2, len(w) - 3))) AS i) WHERE len(w) > 0
), n AS (
  SELECT doc_id, count(*) AS n FROM s GROUP BY doc_id
), pairs AS (
  SELECT a.doc_id AS x, b.doc_id AS y, count(*) AS c FROM s a JOIN s b ON a.g = b.g AND a.doc_id < b.doc_id GROUP BY ALL
), links AS (
  SELECT x, y FROM pairs JOIN n p ON p.doc_id = x JOIN n q ON q.doc_id = y WHERE 100 * c >= 75 * (p.n + q.n - c)
), both_ways AS (
  SELECT x, y FROM links UNION ALL SELECT y, x FROM links
), reach AS (
  SELECT doc_id, doc_id AS r FROM documents
  UNION
  SELECT reach.doc_id, both_ways.y FROM reach JOIN both_ways ON both_ways.x = reach.r
)
SELECT d.doc_id, coalesce(n.n, 0)::BIGINT AS n_shingles, d.c AS component_id, d.doc_id = d.c AS kept
FROM (SELECT doc_id, min(r) AS c FROM reach GROUP BY doc_id) d LEFT JOIN n ON n.doc_id = d.doc_id
"""
