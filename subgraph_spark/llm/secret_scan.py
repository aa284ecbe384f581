"""Secret scans in DataFrame functions only: fixed patterns, and character Markov models of what else looks random.

Two first-order Markov models over character kinds, one of random strings and one of ordinary identifiers,
are trained from labelled samples on the driver; their difference is one table of log-likelihood ratios per
character pair. Random samples are drawn from the alphabets that keys use; ordinary ones are identifiers made of
the corpus's own words, the ``SAMPLE_WORDS`` distinct ones that come first in the order of a hash, found by one
pass over all texts. A candidate is a long run of identifier characters with a letter; it is a secret if the mean
ratio per pair passes a threshold, one for runs with a digit and one for runs without. Thresholds are what
``FALSE`` of the held-back half of the ordinary samples pass. Scanning, positions and scoring stay in built-in
functions.

Spans are code points, end exclusive. Base kinds are leftmost and non-overlapping each, and always stay; the
method's spans (kind ``markov``) are added unless a base span holds them whole.

Defined results: a null text is empty and has no spans; rows are independent; very long texts are scanned
whole; an empty table gives no rows; helper columns carry the prefix ``_ss_``.
"""

from __future__ import annotations

import math
import random
import re
from collections.abc import Callable, Sequence
from dataclasses import dataclass

from pyspark.sql import Column, DataFrame
from pyspark.sql import functions as F

#: Base patterns, least lengths, and the order of kinds.
ASSIGN = r"""(?i:password|passwd|secret|token|api_?key)["']?\x20*[:=]\x20*["']?([A-Za-z0-9+/_.=-]+)"""
ASSIGN_VALUE = 8
ACCESS = r"AKIA[A-Z0-9]{12,}"
HEX = r"[0-9a-f]{32,}"
KINDS = ("assign", "access", "hex", "markov")
KEYWORDS = ("password", "passwd", "secret", "token", "apikey", "api_key")
#: Candidates of the Markov models: the lookahead asks for a letter.
CANDIDATE = r"(?<![A-Za-z0-9+/_-])(?=[+/_0-9-]*[A-Za-z])[A-Za-z0-9+/_-]{16,}"
#: Words of the corpus that ordinary samples are made of, and the share of held-back ones that may pass.
SAMPLE_WORDS, FALSE = 4000, 0.001

#: Character kinds: each lower-case letter by itself, upper case by itself, digits, separators, the rest.
CLASSES = 26 + 26 + 1 + 1 + 1


def class_of(code: int) -> int:
    if 97 <= code <= 122:
        return code - 97
    if 65 <= code <= 90:
        return 26 + code - 65
    if 48 <= code <= 57:
        return 52
    return 53 if code in (45, 95, 43, 47) else 54


#: The alphabets of keys.
ALPHABETS = (
    "ABCDEFGHIJKLMNOPQRSTUVWXYZabcdefghijklmnopqrstuvwxyz0123456789+/",
    "ABCDEFGHIJKLMNOPQRSTUVWXYZabcdefghijklmnopqrstuvwxyz0123456789_-",
    "ABCDEFGHIJKLMNOPQRSTUVWXYZabcdefghijklmnopqrstuvwxyz",
    "abcdefghijklmnopqrstuvwxyz0123456789",
    "ABCDEFGHIJKLMNOPQRSTUVWXYZ0123456789",
    "0123456789abcdef",
)


def syllables(rng: random.Random, size: int = 1000) -> list[str]:
    """Words of syllables, for a corpus that has none."""
    onset, vowel, coda = "b br c ch d f g gr h l m n p pr r s st t th tr v w".split(), "a e i o u ea ou io".split(), ["", "", "l", "n", "r", "s", "t", "nt", "nd"]
    return ["".join(rng.choice(onset) + rng.choice(vowel) + rng.choice(coda) for _ in range(rng.randint(1, 3))) for _ in range(size)]


def samples(words: Sequence[str] = (), seed: int = 11, size: int = 8000) -> list[tuple[str, bool]]:
    """Labelled samples: (string, is random). Ordinary identifiers join words as names and paths do."""
    rng = random.Random(seed)
    words = list(words) or syllables(rng)
    joins = ["_".join, "-".join, "/".join, "".join, lambda p: "".join(x.capitalize() for x in p), lambda p: "_".join(x.upper() for x in p), lambda p: p[0] + "".join(x.capitalize() for x in p[1:])]
    out: list[tuple[str, bool]] = []
    for _ in range(size):
        letters = rng.choice(ALPHABETS)
        out.append(("".join(rng.choice(letters) for _ in range(rng.randint(16, 44))), True))
        parts = [rng.choice(words)]
        while sum(map(len, parts)) < 16:
            parts.append(rng.choice(words))
        tail = rng.choice(["", "", "_", "-"]) + rng.choice(["", "", str(rng.randint(0, 9)), str(rng.randint(10, 2999))])
        out.append((rng.choice(joins)(parts) + tail, False))
    return out


@dataclass(frozen=True)
class Model:
    table: list[float]  # log-likelihood ratio by pair of character kinds
    with_digit: float  # least mean ratio of a run with a digit
    without: float  # the same without


def fit_words(words: Sequence[str] = (), false: float = FALSE) -> Model:
    """Trains on every second pair of samples and takes the thresholds from the others."""
    labelled = samples(words)
    table = train([x for i, x in enumerate(labelled) if i // 2 % 2 == 0])
    found: dict[bool, list[float]] = {True: [], False: []}
    for i, (text, label) in enumerate(labelled):
        if i // 2 % 2 and not label:
            found[any(c.isdigit() for c in text)].append(mean_ratio(text, table))
    limit = {k: sorted(v)[min(len(v) - 1, int((1 - false) * len(v)))] for k, v in found.items()}
    return Model(table, max(0.0, limit[True]), max(0.0, limit[False]))


def fit(docs: DataFrame, text: str = "text", size: int = SAMPLE_WORDS) -> Model:
    """A model whose ordinary samples are made of the corpus's words; at most ``size`` words reach the driver."""
    words = docs.select(F.explode(F.array_distinct(F.regexp_extract_all(F.lower(F.col(text)), F.lit("[a-z]{3,15}"), F.lit(0)))).alias("w"))
    rows = words.distinct().orderBy(F.xxhash64("w"), "w").limit(size).collect()
    return fit_words(sorted(r["w"] for r in rows))


def train(labelled: Sequence[tuple[str, bool]], smooth: float = 0.5) -> list[float]:
    """Log-likelihood ratio (random over ordinary) of each pair of character kinds, row by row."""
    tables = []
    for wanted in (True, False):
        n = [[smooth] * CLASSES for _ in range(CLASSES)]
        for text, label in labelled:
            if label == wanted:
                kinds = [class_of(ord(c)) for c in text]
                for a, b in zip(kinds, kinds[1:], strict=False):
                    n[a][b] += 1
        tables.append([[math.log(x / sum(row)) for x in row] for row in n])
    return [round(p - q, 6) for r, s in zip(*tables, strict=True) for p, q in zip(r, s, strict=True)]


def mean_ratio(text: str, table: Sequence[float]) -> float:
    """The same score in plain Python, for training and tests."""
    kinds = [class_of(ord(c)) for c in text]
    return sum(table[a * CLASSES + b] for a, b in zip(kinds, kinds[1:], strict=False)) / max(1, len(kinds) - 1)


def let(value: Column, body: Callable[[Column], Column]) -> Column:
    """Binds a value once inside an expression."""
    return F.get(F.transform(F.array(value), body), F.lit(0))


def matches(text: Column, pattern: str) -> Column:
    """Array of (s, e, m) of all leftmost non-overlapping matches: what lies between them gives the places."""
    found = F.regexp_extract_all(text, F.lit(pattern), F.lit(0))
    gaps = F.split(text, pattern, -1)

    def places(pair: Column) -> Column:
        return F.aggregate(
            F.arrays_zip(pair["m"].alias("m"), F.slice(pair["g"], F.lit(1), F.size(pair["m"])).alias("g")),
            F.struct(F.lit(0).alias("at"), F.array().cast("array<struct<s:int,e:int,m:string>>").alias("out")),
            lambda acc, x: let(
                acc["at"] + F.length(x["g"]),
                lambda s: F.struct(
                    (s + F.length(x["m"])).alias("at"),
                    F.concat(acc["out"], F.array(F.struct(s.alias("s"), (s + F.length(x["m"])).alias("e"), x["m"].alias("m")))).alias("out"),
                ),
            ),
            lambda acc: acc["out"],
        )

    return let(F.struct(found.alias("m"), gaps.alias("g")), places)


def random_ratio(candidate: Column, table: Column) -> Column:
    """Mean log-likelihood ratio over the candidate's character pairs."""

    def kind(c: Column) -> Column:
        code = F.ascii(c)
        return (
            F.when((code >= 97) & (code <= 122), code - 97)
            .when((code >= 65) & (code <= 90), code - 65 + 26)
            .when((code >= 48) & (code <= 57), F.lit(52))
            .when(code.isin(45, 95, 43, 47), F.lit(53))
            .otherwise(F.lit(54))
        )

    return let(
        F.transform(F.split(candidate, "", -1), kind),
        lambda k: F.aggregate(
            F.sequence(F.lit(1), F.size(k) - 1),
            F.lit(0.0),
            lambda s, i: s + F.get(table, F.get(k, i - 1) * CLASSES + F.get(k, i)),
        )
        / F.greatest(F.size(k) - 1, F.lit(1)),
    )


NONE = "array<struct<s:int,e:int,m:string>>"


def spans(docs: DataFrame, text: str = "text", model: Model | None = None) -> DataFrame:
    """docs with _ss_base and _ss_added: sorted arrays of (s, r, e, kind) with r the rank of the kind."""
    model = model or fit(docs, text)
    ratios = F.lit([float(x) for x in model.table])
    t = F.coalesce(F.col(text), F.lit(""))
    nothing = F.array().cast(NONE)
    low = F.lower(t)
    hinted = F.lit(False)
    for word in KEYWORDS:
        hinted = hinted | low.contains(word)
    out = docs.withColumn("_ss_assign", F.when(hinted, F.filter(matches(t, ASSIGN), lambda x: F.length(F.regexp_extract(x["m"], ASSIGN, 1)) >= ASSIGN_VALUE)).otherwise(nothing))
    out = out.withColumn("_ss_access", F.when(t.contains("AKIA"), matches(t, ACCESS)).otherwise(nothing))
    out = out.withColumn("_ss_hex", F.when(t.rlike(HEX), matches(t, HEX)).otherwise(nothing))
    out = out.withColumn("_ss_free", F.when(t.rlike(CANDIDATE), matches(t, CANDIDATE)).otherwise(nothing))

    def ranked(name: str, rank: int) -> Column:
        return F.transform(F.col(name), lambda x: F.struct(x["s"].alias("s"), F.lit(rank).alias("r"), x["e"].alias("e"), F.lit(KINDS[rank]).alias("kind")))

    base = F.array_sort(F.concat(*(ranked(f"_ss_{KINDS[r]}", r) for r in range(3))))
    out = out.withColumn("_ss_base", base)
    is_new = lambda x: ~F.exists("_ss_base", lambda b: (b["s"] <= x["s"]) & (x["e"] <= b["e"]))
    least = lambda x: F.when(x["m"].rlike("[0-9]"), F.lit(model.with_digit)).otherwise(F.lit(model.without))
    free = F.filter("_ss_free", lambda x: is_new(x) & (random_ratio(x["m"], ratios) > least(x)))
    out = out.withColumn("_ss_free", F.when(F.size("_ss_free") > 0, free).otherwise(F.col("_ss_free")))
    return out.withColumn("_ss_all", F.array_sort(F.concat(F.col("_ss_base"), ranked("_ss_free", 3))))


def listed(found: Column) -> Column:
    """kind:start:end of each span, comma-joined."""
    return F.concat_ws(",", F.transform(found, lambda x: F.concat_ws(":", x["kind"], x["s"].cast("string"), x["e"].cast("string"))))


def scan(docs: DataFrame, key: str = "doc_id", text: str = "text", model: Model | None = None) -> DataFrame:
    """Key, counts of the base kinds and of the method's, base_sha256 and spans of every text."""
    out = spans(docs, text, model)
    return out.select(
        key,
        F.size("_ss_assign").cast("long").alias("n_assign"),
        F.size("_ss_access").cast("long").alias("n_access"),
        F.size("_ss_hex").cast("long").alias("n_hex"),
        F.size("_ss_free").cast("long").alias("n_markov"),
        F.sha2(listed(F.col("_ss_base")), 256).alias("base_sha256"),
        listed(F.col("_ss_all")).alias("spans"),
    )


def redact(docs: DataFrame, text: str = "text", mark: str = "[secret]") -> DataFrame:
    """docs with each group of overlapping spans replaced by a mark; texts without spans are untouched."""
    names = docs.columns
    out = spans(docs, text)
    t = F.col(text)

    def step(acc: Column, x: Column) -> Column:
        fresh = x["s"] >= acc["at"]
        return F.struct(
            F.greatest(acc["at"], x["e"]).alias("at"),
            F.when(fresh, F.concat(acc["out"], F.substring(t, acc["at"] + 1, x["s"] - acc["at"]), F.lit(mark))).otherwise(acc["out"]).alias("out"),
        )

    new = F.aggregate(
        "_ss_all",
        F.struct(F.lit(0).alias("at"), F.lit("").alias("out")),
        step,
        lambda acc: F.concat(acc["out"], F.substring(t, acc["at"] + 1, F.length(t))),
    )
    return out.withColumn(text, F.when(F.size("_ss_all") > 0, new).otherwise(t)).select(names)


def reference_spans(text: str | None, model: Model | None = None) -> list[tuple[int, int, int, str]]:
    """The spans in plain Python, for tests and audits; without a model the base ones alone."""
    text = text or ""
    found = []
    for rank, pattern in enumerate([ASSIGN, ACCESS, HEX]):
        for m in re.finditer(pattern, text, re.ASCII):
            if rank or len(m.group(1)) >= ASSIGN_VALUE:
                found.append((m.start(), rank, m.end(), KINDS[rank]))
    if model:
        base = list(found)
        for m in re.finditer(CANDIDATE, text, re.ASCII):
            least = model.with_digit if re.search("[0-9]", m[0]) else model.without
            if mean_ratio(m[0], model.table) > least and not any(s <= m.start() and m.end() <= e for s, _, e, _ in base):
                found.append((m.start(), 3, m.end(), KINDS[3]))
    return sorted(found)
