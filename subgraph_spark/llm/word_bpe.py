"""BPE encoding and decoding with a pair occurrence index.

The distinct words of a chunk are laid out as one symbol array with links to the neighbours. An index maps
each adjacent pair that has a merge to all its positions; ranks with positions wait in a heap. The lowest
active rank is taken, all its positions are merged from left to right, and only the lists of the pairs that
a merge destroys or creates change. Words never touch each other, so the lowest rank overall is also the
lowest rank of each word that holds it, and the result equals the word-by-word rule.

The vocabulary is read from a ``tokenizers`` JSON file (a parameter); nothing is trained or copied. The split
into words follows that file's normaliser and pre-tokeniser: NFC, lower case, contractions, runs of letters,
single digits, runs of other characters; white space is dropped; special tokens are cut out beforehand.

Defined results: null text as empty (no ids, empty decoding); rows are independent, so ties, repeats and
empty tables need no rule; very long texts are encoded whole.
"""

from __future__ import annotations

import hashlib
import heapq
import json
import re
import unicodedata
import zlib
from collections.abc import Iterable, Iterator
from functools import lru_cache
from itertools import chain, pairwise, repeat

import numpy as np
import pyarrow as pa
from pyspark.sql import DataFrame
from pyspark.sql import functions as F
from tokenizers import Regex, Tokenizer
from tokenizers.pre_tokenizers import Split

from subgraph_spark.llm import textbuf

#: Words kept encoded per worker; the store is emptied when full, which costs time but changes nothing.
WORDS_KEPT = 600_000
#: Text bytes encoded together.
CHUNK = 6 << 20


def byte_letters() -> list[str]:
    """The printable stand-in of each byte: itself where printable Latin-1, else the next free code from 256."""
    printable = [*range(0x21, 0x7F), *range(0xA1, 0xAD), *range(0xAE, 0x100)]
    out, free = [""] * 256, 256
    for b in range(256):
        if b in printable:
            out[b] = chr(b)
        else:
            out[b], free = chr(free), free + 1
    return out


#: Texts of these characters alone are split by the standard library's faster engine; the classes are the same.
COMMON = re.compile(r"[^\t\n\x0b\x0c\r\x20-\x7e\u00c0-\u00d6\u00d8-\u00f6\u00f8-\u024f\u2010-\u2027]")
_LETTERS = r"a-z\u00df-\u00f6\u00f8-\u024f"
FAST_WORD = re.compile(rf"'s|'t|'re|'ve|'m|'ll|'d|[{_LETTERS}]+|[0-9]|[^\s{_LETTERS}0-9]+")


class WordBpe:
    """Encoder and decoder for a vocabulary file; keeps the ids of words it has met."""

    def __init__(self, path: str):
        with open(path, encoding="utf-8") as f:
            spec = json.load(f)
        model = spec["model"]
        self.suffix = model.get("end_of_word_suffix") or ""
        vocab: dict[str, int] = model["vocab"]
        self.special = {t["content"]: t["id"] for t in spec.get("added_tokens", [])}
        self.token_of = [""] * (max([*vocab.values(), *self.special.values()]) + 1)
        for token, i in [*vocab.items(), *self.special.items()]:
            self.token_of[i] = token
        rules: dict[int, tuple[int, int, int, int]] = {}
        for rank, pair in enumerate(model["merges"]):
            left, right = pair if isinstance(pair, list) else pair.split(" ")
            x, y = vocab[left], vocab[right]
            rules.setdefault(x << 20 | y, (rank, x, y, vocab[left + right]))
        self.keys = np.array(sorted(rules), np.int64)
        self.rank_of_key = np.array([rules[k][0] for k in self.keys.tolist()], np.int64)
        self.rule = {r[0]: r[1:] for r in rules.values()}
        letters = byte_letters()
        self.inner = np.array([vocab.get(c, -2) for c in letters], np.int64)
        self.final = np.array([vocab.get(c + self.suffix, -2) for c in letters], np.int64)
        patterns = [p["pattern"]["Regex"] for p in spec["pre_tokenizer"]["pretokenizers"] if p["type"] == "Split"]
        # other texts: the library's own normaliser and splitter, whose character tables have a version of their own
        self.normal = Tokenizer.from_file(path).normalizer
        self.split = Split(Regex(patterns[0]), behavior="removed", invert=True)
        self.cut = re.compile("|".join(map(re.escape, self.special))) if self.special else None
        self.forget()

    def forget(self) -> None:
        self.known: dict[str, int] = dict(zip(self.special, range(len(self.special)), strict=True))
        self.flat = np.array(list(self.special.values()), np.int64)
        self.begin = np.arange(len(self.special) + 1)

    def words(self, text: str) -> list[str]:
        """Pre-tokens of a text without special tokens."""
        if text.isascii() and COMMON.search(text) is None:
            return FAST_WORD.findall(text.lower())
        low = unicodedata.normalize("NFC", text).lower()
        if COMMON.search(low) is None:
            return FAST_WORD.findall(low)
        return [w for w, _ in self.split.pre_tokenize_str(self.normal.normalize_str(text))]

    def pieces(self, text: str) -> list[str]:
        """Pre-tokens, and special tokens as they stand: no pre-token holds white space and brackets as they do."""
        if self.cut is None or "<|" not in text:
            return self.words(text)
        out, at = [], 0
        for m in self.cut.finditer(text):
            out += self.words(text[at : m.start()])
            out.append(m.group())
            at = m.end()
        return out + self.words(text[at:])

    def learn(self, words: Iterable[str]) -> None:
        """Encodes the words not met before, all together through the pair occurrence index."""
        known = self.known
        new = [w for w in dict.fromkeys(words) if w not in known]
        if not new:
            return
        raw, offsets = textbuf.buffer(pa.array(new, pa.large_string()))
        symbols = self.inner[raw]
        symbols[offsets[1:] - 1] = self.final[raw[offsets[1:] - 1]]
        self._merge_all(symbols, offsets)
        alive = symbols >= 0
        count = np.add.reduceat(alive, offsets[:-1], dtype=np.int64)
        known.update(zip(new, range(len(self.begin) - 1, len(self.begin) - 1 + len(new)), strict=True))
        self.flat = np.concatenate([self.flat, symbols[alive]])
        self.begin = np.concatenate([self.begin, self.begin[-1] + np.cumsum(count)])

    def _merge_all(self, symbols: np.ndarray, offsets: np.ndarray) -> None:
        """Merges in place; a position swallowed by its left neighbour holds -1."""
        n = len(symbols)
        after, before = np.arange(1, n + 1), np.arange(-1, n - 1)
        after[offsets[1:] - 1] = -1
        before[offsets[:-1]] = -1
        index: dict[int, list[np.ndarray]] = {}
        heap: list[int] = []

        def enter(at: np.ndarray) -> None:
            """Adds positions to the lists of the pairs that begin there."""
            key = symbols[at] << 20 | symbols[after[at]]
            k = np.minimum(np.searchsorted(self.keys, key), len(self.keys) - 1)
            ok = self.keys[k] == key
            if not ok.any():
                return
            rank, at = self.rank_of_key[k[ok]], at[ok]
            order = np.argsort(rank, kind="stable")
            rank, at = rank[order], at[order]
            cuts = [0, *(np.flatnonzero(rank[1:] != rank[:-1]) + 1).tolist(), len(rank)]
            for a, b in pairwise(cuts):
                r = int(rank[a])
                if r in index:
                    index[r].append(at[a:b])
                else:
                    index[r] = [at[a:b]]
                    heapq.heappush(heap, r)

        enter(np.flatnonzero(after >= 0))
        while heap:
            rank = heapq.heappop(heap)
            lists = index.pop(rank)
            left, right, made = self.rule[rank]
            at = np.unique(np.concatenate(lists)) if len(lists) > 1 else lists[0]
            at = at[(symbols[at] == left) & (after[at] >= 0)]
            at = at[symbols[after[at]] == right]
            if left == right and len(at) > 1:  # overlapping occurrences: from left to right
                kept, last = [], -1
                for i, j in zip(at.tolist(), after[at].tolist(), strict=True):
                    if i != last:
                        kept.append(i)
                        last = j
                at = np.array(kept, np.int64)
            if not len(at):
                continue
            gone = after[at]
            symbols[at], symbols[gone] = made, -1
            then = after[gone]
            after[at] = then
            has = then >= 0
            before[then[has]] = at[has]
            first = before[at]
            enter(np.unique(np.concatenate([at[has], first[first >= 0]])))

    def encode_batch(self, texts: list[str]) -> tuple[np.ndarray, np.ndarray]:
        """(ids, offsets): the ids of all texts as little-endian unsigned 32-bit integers, and where each begins."""
        pieces = [self.pieces(t) for t in texts]
        words = list(chain.from_iterable(pieces))
        k = np.fromiter(map(self.known.get, words, repeat(-1)), np.int64, len(words))
        missing = np.flatnonzero(k < 0)
        if len(missing):  # only words not met before are looked up twice
            new = [words[i] for i in missing.tolist()]
            self.learn(new)
            k[missing] = np.fromiter(map(self.known.__getitem__, new), np.int64, len(new))
        size = self.begin[k + 1] - self.begin[k]
        ends = np.cumsum(size)
        place = np.repeat(self.begin[k] - (ends - size), size) + np.arange(ends[-1] if len(ends) else 0)
        ids = self.flat[place].astype("<u4")
        word_at = np.cumsum([0, *map(len, pieces)])
        offsets = np.concatenate([[0], ends])[word_at]
        if len(self.known) > WORDS_KEPT:
            self.forget()
        return ids, offsets

    def decode(self, ids: Iterable[int]) -> str:
        """Tokens joined by spaces, word ends kept, as the file names no decoder."""
        token_of = self.token_of
        return " ".join([token_of[i] for i in ids])


@lru_cache(maxsize=2)
def load(path: str) -> WordBpe:
    return WordBpe(path)


def encode_table(docs: DataFrame, path: str, key: str = "doc_id", text: str = "text") -> DataFrame:
    """Key, n_tokens and ids (binary, little-endian unsigned 32-bit) of every text."""
    kind = docs.schema[key].dataType.simpleString()

    def run(batches: Iterable[pa.RecordBatch]) -> Iterator[pa.RecordBatch]:
        bpe = load(path)
        for part in textbuf.chunks(batches, "t", CHUNK):
            ids, at = bpe.encode_batch([t or "" for t in part.column("t").to_pylist()])
            rows = [ids[a:b].tobytes() for a, b in pairwise(at.tolist())]
            yield pa.RecordBatch.from_arrays([part.column("k"), pa.array(np.diff(at)), pa.array(rows, pa.binary())], [key, "n_tokens", "ids"])

    return docs.select(F.col(key).alias("k"), F.col(text).alias("t")).mapInArrow(run, f"`{key}` {kind}, n_tokens long, ids binary")


def decode_table(encoded: DataFrame, path: str, key: str = "doc_id") -> DataFrame:
    """Key and decoded text of rows made by encode_table."""
    kind = encoded.schema[key].dataType.simpleString()

    def run(batches: Iterable[pa.RecordBatch]) -> Iterator[pa.RecordBatch]:
        bpe = load(path)
        for part in textbuf.chunks(batches, "ids", CHUNK):
            rows = [bpe.decode(np.frombuffer(b or b"", "<u4").tolist()) for b in part.column("ids").to_pylist()]
            yield pa.RecordBatch.from_arrays([part.column("k"), pa.array(rows, pa.string())], [key, "decoded"])

    return encoded.select(F.col(key).alias("k"), "ids").mapInArrow(run, f"`{key}` {kind}, decoded string")


def round_trip(docs: DataFrame, path: str, key: str = "doc_id", text: str = "text") -> DataFrame:
    """Key, n_tokens, ids_sha256 and decoded_sha256 of every text, encoded and decoded again."""
    kind = docs.schema[key].dataType.simpleString()

    def run(batches: Iterable[pa.RecordBatch]) -> Iterator[pa.RecordBatch]:
        bpe = load(path)
        for part in textbuf.chunks(batches, "t", CHUNK):
            ids, at = bpe.encode_batch([t or "" for t in part.column("t").to_pylist()])
            rows = [ids[a:b] for a, b in pairwise(at.tolist())]
            cols = [
                part.column("k"),
                pa.array(np.diff(at)),
                pa.array([hashlib.sha256(r.tobytes()).hexdigest() for r in rows], pa.string()),
                pa.array([hashlib.sha256(bpe.decode(r.tolist()).encode()).hexdigest() for r in rows], pa.string()),
            ]
            yield pa.RecordBatch.from_arrays(cols, [key, "n_tokens", "ids_sha256", "decoded_sha256"])

    return docs.select(F.col(key).alias("k"), F.col(text).alias("t")).mapInArrow(
        run, f"`{key}` {kind}, n_tokens long, ids_sha256 string, decoded_sha256 string"
    )


def piece_rows(row: np.ndarray, end_id: int, limit: int) -> list[tuple[int, int, int, int]]:
    """(piece, start, length, crc32) of a text's ids followed by the end id, cut at the limit."""
    ids = np.append(row, np.uint32(end_id)).astype("<u4")
    return [(k, s, len(p := ids[s : s + limit]), zlib.crc32(p.tobytes())) for k, s in enumerate(range(0, len(ids), limit))]
