"""Language-model scoring with an Elias-Fano n-gram trie.

The corpus is cut into blocks of whole documents. Words of a block go to shards by their hashes, which count them and
give each a number of its own; then pairs of such numbers go to shards by theirs. A frequent one has one entry for each
block, so no shard grows with its frequency. A shard of pairs sums the entries, builds its part of the trie, looks up
every block's entries in it and sends the answers back in the order they came. No vocabulary, trie or count is gathered
on the driver, which sees three sums.
"""

from __future__ import annotations

import os
import tempfile
import zlib
from collections.abc import Iterator
from dataclasses import dataclass
from itertools import count

import numpy as np
import pandas as pd
import zstandard
from pyspark import TaskContext
from pyspark.sql import DataFrame
from pyspark.sql import functions as F

from sitejoin.llm.common import Scratch, by_value, release, table

by_value(__name__)

BLOCK_TOKENS, BLOCKS_A_SHARD, PRIOR, HELD, FOLDS = 750_000, 3, 50.0, 2, 7
#: The number of a document's begin as a context and of its end as a word; words have numbers from 1 on.
EDGE = 0
#: log10 of probabilities from -12 to 0 in 255 steps; code 0 is for pairs that training lacks.
LOWEST, STEPS = -12.0, 254


class EliasFano:
    """A non-decreasing sequence of 64-bit integers: low bits packed, high bits in unary. Little-endian buffers."""

    def __init__(self, n: int, low_bits: int, low: np.ndarray, high: np.ndarray):
        self.n, self.low_bits, self.low, self.high = n, low_bits, low, high
        self._ones = self._before = None

    @classmethod
    def encode(cls, values: np.ndarray) -> "EliasFano":
        v = values.astype(np.uint64)
        n = len(v)
        if not n:
            return cls(0, 0, np.zeros(8, np.uint8), np.zeros(0, np.uint8))
        bits = min(56, max(0, int(int(v[-1]) // n).bit_length() - 1))
        top = (v >> np.uint64(bits)).astype(np.int64)
        marks = np.zeros(n + int(top[-1]) + 1, np.uint8)
        marks[top + np.arange(n)] = 1
        parts = []
        for at in range(0, n, 1 << 15):
            part = v[at : at + (1 << 15)]
            grid = (part[:, None] >> np.arange(bits, dtype=np.uint64)) & np.uint64(1)
            parts.append(np.packbits(grid.astype(np.uint8).ravel(), bitorder="little"))
        return cls(n, bits, np.concatenate([*parts, np.zeros(8, np.uint8)]), np.packbits(marks, bitorder="little"))

    def to_bytes(self) -> bytes:
        head = np.array([self.n, self.low_bits, len(self.low), len(self.high)], np.int64)
        return head.tobytes() + self.low.tobytes() + self.high.tobytes()

    @classmethod
    def view(cls, buffer: np.ndarray) -> tuple["EliasFano", int]:
        """The sequence at the start of a byte array, which may be memory-mapped, and the bytes it takes."""
        n, bits, a, b = np.frombuffer(buffer[:32].tobytes(), np.int64).tolist()
        return cls(n, bits, buffer[32 : 32 + a], buffer[32 + a : 32 + a + b]), 32 + a + b

    def lows(self, i: np.ndarray) -> np.ndarray:
        if not self.low_bits:
            return np.zeros(len(i), np.uint64)
        at = i * self.low_bits
        byte, out = at >> 3, np.zeros(len(i), np.uint64)
        for k in range(8):
            out |= self.low[byte + k].astype(np.uint64) << np.uint64(8 * k)
        return (out >> (at & 7).astype(np.uint64)) & np.uint64((1 << self.low_bits) - 1)

    def _directory(self) -> None:
        if self._ones is None:
            bits = np.unpackbits(self.high, bitorder="little")
            self._ones = np.flatnonzero(bits)
            top = self._ones - np.arange(self.n)
            self._before = np.searchsorted(top, np.arange(int(top[-1]) + 2 if self.n else 1))

    def get(self, i: np.ndarray) -> np.ndarray:
        """Values at positions."""
        self._directory()
        return ((self._ones[i] - i).astype(np.uint64) << np.uint64(self.low_bits)) | self.lows(i)

    def decode(self) -> np.ndarray:
        return self.get(np.arange(self.n))

    def successor(self, x: np.ndarray) -> np.ndarray:
        """Position of the first value >= x, or n: the high part's bucket, then bisection of its low parts."""
        self._directory()
        top = np.minimum(x >> np.uint64(self.low_bits), np.uint64(len(self._before) - 1)).astype(np.int64)
        beyond = (x >> np.uint64(self.low_bits)).astype(np.uint64) > np.uint64(len(self._before) - 1)
        a = self._before[top].copy()
        b = self._before[np.minimum(top + 1, len(self._before) - 1)]
        want = x & np.uint64((1 << self.low_bits) - 1)
        a[beyond] = self.n
        b = np.where(beyond, self.n, b)
        live = np.flatnonzero(a < b)
        while len(live):
            mid = (a[live] + b[live]) >> 1
            less = self.lows(mid) < want[live]
            a[live[less]] = mid[less] + 1
            b[live[~less]] = mid[~less]
            live = live[a[live] < b[live]]
        return a


def starts(keys: np.ndarray) -> np.ndarray:
    """Positions at which the context of sorted keys changes."""
    return np.flatnonzero(np.append(True, keys[1:] >> np.uint64(32) != keys[:-1] >> np.uint64(32))) if len(keys) else np.zeros(0, int)


class Trie:
    """Two levels of Elias-Fano sequences with quantised smoothed probabilities.

    The first holds words as contexts, each with its own probability, its back-off weight and a pointer; the second
    their successors, stored relative to the context's rank, with the probability after it.
    """

    def __init__(self, contexts: EliasFano, pointers: EliasFano, successors: EliasFano, codes: np.ndarray, singles: np.ndarray, weights: np.ndarray):
        self.contexts, self.pointers, self.successors, self.codes, self.singles, self.weights = contexts, pointers, successors, codes, singles, weights

    @classmethod
    def build(cls, keys: np.ndarray, codes: np.ndarray, singles: np.ndarray, weights: np.ndarray) -> "Trie":
        """From sorted distinct keys (context << 32 | word), and codes for each of them and each distinct context."""
        first = starts(keys)
        rank = np.repeat(np.arange(len(first)), np.diff(np.append(first, len(keys))))
        relative = rank.astype(np.uint64) << np.uint64(32) | keys & np.uint64(0xFFFFFFFF)
        ef = EliasFano.encode
        return cls(ef(keys[first] >> np.uint64(32)), ef(np.append(first, len(keys))), ef(relative), *(c.astype(np.uint8) for c in (codes, singles, weights)))

    def save(self, path: str) -> None:
        with open(path, "wb") as f:
            for level in (self.contexts, self.pointers, self.successors):
                f.write(level.to_bytes())
            for codes in (self.codes, self.singles, self.weights):
                f.write(codes.tobytes())

    @classmethod
    def open(cls, path: str) -> "Trie":
        """Levels mapped into memory."""
        data, at, levels = np.memmap(path, np.uint8, "r"), 0, []
        for _ in range(3):
            level, size = EliasFano.view(data[at:])
            levels.append(level)
            at += size
        cuts = np.cumsum([at, levels[2].n, levels[0].n, levels[0].n])
        return cls(*levels, *(data[x:y] for x, y in zip(cuts, cuts[1:])))

    def lookup(self, keys: np.ndarray) -> np.ndarray:
        """Codes of keys, 0 where the trie lacks one."""
        out = np.zeros(len(keys), np.uint8)
        if not self.successors.n or not len(keys):
            return out
        context = keys >> np.uint64(32)
        i = self.contexts.successor(context)
        hit = np.flatnonzero(i < self.contexts.n)
        hit = hit[self.contexts.get(i[hit]) == context[hit]]
        rank = i[hit]
        want = rank.astype(np.uint64) << np.uint64(32) | keys[hit] & np.uint64(0xFFFFFFFF)
        j = self.successors.successor(want)
        good = j < self.pointers.get(rank + 1).astype(np.int64)
        hit, want, j = hit[good], want[good], j[good]
        good = self.successors.get(j) == want
        out[hit[good]] = self.codes[j[good]]
        return out


def quantise(p: np.ndarray) -> np.ndarray:
    return 1 + np.clip(np.rint((np.log10(p) / LOWEST) * STEPS), 0, STEPS).astype(np.uint8)


def restore(code: np.ndarray) -> np.ndarray:
    return np.where(code > 0, 10.0 ** (LOWEST * (code.astype(float) - 1) / STEPS), 0.0)


def _mix(x: np.ndarray) -> np.ndarray:
    x = (x ^ (x >> np.uint64(31))) * np.uint64(0x9E3779B97F4A7C15)
    return x ^ (x >> np.uint64(29))


def held_out(doc_id: object) -> bool:
    return not pd.isna(doc_id) and zlib.crc32(str(int(doc_id)).encode()) % FOLDS == HELD


def ranked(known: dict[bytes, int], tokens: np.ndarray) -> tuple[bytes, bytes]:
    """A block's words by falling frequency and its tokens as such ranks, in byte planes; both compressed."""
    order = np.argsort(-np.bincount(tokens, minlength=len(known)), kind="stable")
    rank = np.empty(len(known), np.uint32)
    rank[order] = np.arange(len(known), dtype=np.uint32)
    names, pack = list(known), zstandard.ZstdCompressor(level=3)
    planes = np.ascontiguousarray(rank[tokens].view(np.uint8).reshape(-1, 4).T) if len(tokens) else np.zeros(0, np.uint8)
    return pack.compress(b"\n".join([names[i] for i in order.tolist()])), pack.compress(planes.tobytes())


def blocks(docs: DataFrame, tokens: int = BLOCK_TOKENS) -> DataFrame:
    """Whole documents as local word numbers: (block, doc_ids, held, sizes, words, tokens, train_tokens, train_docs)."""

    def run(batches: Iterator[pd.DataFrame]) -> Iterator[pd.DataFrame]:
        base = TaskContext.get().partitionId() << 24
        number, ids, held, sizes, parts, size, known = 0, [], [], [], [], 0, {}

        def emit() -> pd.DataFrame:
            words, tokens = ranked(known, np.concatenate([*parts, np.zeros(0, np.uint32)]))
            train = [n for n, h in zip(sizes, held) if not h]
            return pd.DataFrame(
                {
                    "block": [base + number], "doc_ids": [ids], "held": [held], "sizes": [np.array(sizes, np.uint32).tobytes()],
                    "words": [words], "tokens": [tokens],
                    "train_tokens": [sum(train) + len(train)], "train_docs": [len(train)],
                }
            )

        for b in batches:
            for i, text in zip(b["doc_id"], b["text"]):
                words = (text or "").encode().lower().split()
                fresh = count(len(known))
                for w in dict.fromkeys(words):
                    if w not in known:
                        known[w] = next(fresh)
                parts.append(np.fromiter(map(known.__getitem__, words), np.uint32, len(words)))
                ids.append(None if pd.isna(i) else int(i))
                held.append(held_out(i))
                sizes.append(len(words))
                size += len(words) + 1
                if size >= tokens:
                    yield emit()
                    number, ids, held, sizes, parts, size, known = number + 1, [], [], [], [], 0, {}
        if ids:
            yield emit()

    return docs.select(F.col("doc_id").cast("bigint"), "text").mapInPandas(
        run,
        "block long, doc_ids array<long>, held array<boolean>, sizes binary, words binary, tokens binary, train_tokens long, train_docs long",
    )


@dataclass
class Block:
    """A block's tokens laid out with each document's end, and its distinct pair keys."""

    words: list[bytes]
    held: np.ndarray
    sizes: np.ndarray
    tokens: np.ndarray

    @classmethod
    def of(cls, words: bytes | None, held: list[bool], sizes: bytes, tokens: bytes) -> "Block":
        """A block; without ``words`` it has numbers only."""
        open_ = zstandard.ZstdDecompressor().decompress
        words, planes = open_(words) if words else b"", np.frombuffer(open_(tokens), np.uint8)
        plain = np.ascontiguousarray(planes.reshape(4, -1).T).view(np.uint32).ravel()
        return cls(words.split(b"\n") if words else [], np.array(held, bool), np.frombuffer(sizes, np.uint32).astype(np.int64), plain)

    def train_counts(self) -> np.ndarray:
        mask = np.repeat(~self.held, self.sizes)
        return np.bincount(self.tokens[mask], minlength=len(self.words))

    def shards(self, n: int) -> np.ndarray:
        return np.fromiter(map(zlib.crc32, self.words), np.int64, len(self.words)) % n

    def laid_out(self) -> tuple[np.ndarray, np.ndarray, np.ndarray]:
        """Local numbers of contexts and words (-1: a document's begin or end) and each one's document."""
        doc = np.repeat(np.arange(len(self.sizes)), self.sizes + 1)
        last = np.cumsum(self.sizes + 1) - 1
        word = np.full(len(doc), -1, np.int64)
        inside = np.ones(len(doc), bool)
        inside[last] = False
        word[inside] = self.tokens
        context = np.append(-1, word[:-1]) if len(word) else word
        return context, word, doc

    def pairs(self, numbers: np.ndarray) -> tuple[np.ndarray, np.ndarray, np.ndarray]:
        """Distinct keys of corpus-wide word numbers, the key number of each token, each token's document."""
        context, word, doc = self.laid_out()
        name = np.append(numbers.astype(np.uint64), np.uint64(EDGE))
        keys, at = np.unique(name[context] << np.uint64(32) | name[word], return_inverse=True)
        return keys, at, doc


def _word_parts(shards: int):
    def run(batches: Iterator[pd.DataFrame]) -> Iterator[pd.DataFrame]:
        for b in batches:
            for r in b.itertuples():
                block = Block.of(r.words, r.held, r.sizes, r.tokens)
                counts, shard, out = block.train_counts(), block.shards(shards), []
                order = np.argsort(shard, kind="stable")
                for part in np.split(order, np.flatnonzero(np.diff(shard[order])) + 1) if len(order) else []:
                    blob = b"\n".join([block.words[i] for i in part.tolist()])
                    out.append((int(shard[part[0]]), r.block, _pack(np.diff(part, prepend=0)), blob, _pack(counts[part])))
                yield pd.DataFrame(out, columns=["shard", "block", "at", "words", "counts"])

    return run


def _sum_words(shards: int):
    return lambda rows: _summed(rows, shards)


def _summed(rows: pd.DataFrame, shards: int) -> pd.DataFrame:
    """Corpus counts and numbers of a shard's words, block by block in the order they came."""
    number: dict[bytes, int] = {}
    places = []
    for blob in rows["words"]:
        words = blob.split(b"\n")
        for w in words:
            if w not in number:
                number[w] = len(number)
        places.append(np.fromiter(map(number.__getitem__, words), np.int64, len(words)))
    total = np.zeros(len(number), np.int64)
    for at, counts in zip(places, rows["counts"]):
        total[at] += _unpack(counts)  # a block names a word once
    shard = int(rows["shard"].iat[0])
    if len(number) and (len(number) - 1) * shards + shard + 1 >= 1 << 32:
        raise ValueError("more words than numbers of 32 bits")
    answers = [_pack(np.stack([total[at], at * shards + shard + 1])) for at in places]
    known = [int((total > 0).sum())] + [0] * (len(rows) - 1)
    most = (len(number) - 1) * shards + shard + 1
    return pd.DataFrame({"block": rows["block"], "at": rows["at"], "answer": answers, "known": known, "most": most})


def _pack(values: np.ndarray) -> bytes:
    """Integers of up to 40 bits in byte planes, compressed."""
    planes = np.ascontiguousarray(values.ravel().astype(np.int64).view(np.uint8).reshape(-1, 8)[:, :5].T)
    return zstandard.ZstdCompressor(level=1).compress(planes.tobytes())


def _unpack(raw: bytes) -> np.ndarray:
    planes = np.frombuffer(zstandard.ZstdDecompressor().decompress(raw), np.uint8).reshape(5, -1)
    out = np.zeros((planes.shape[1], 8), np.uint8)
    out[:, :5] = planes.T
    return out.view(np.int64).ravel()


def _named(block: Block, answers: pd.DataFrame, train_docs: int) -> tuple[np.ndarray, np.ndarray]:
    """Corpus counts and numbers of a block's words; the last entry is a document's edge."""
    n = int(block.tokens.max(initial=0)) + 2  # every word of a block occurs in it
    counts, numbers = np.zeros(n, np.int64), np.zeros(n, np.int64)
    counts[-1] = train_docs
    for at, answer in zip(answers["at"], answers["answer"]):
        got = _unpack(answer)
        half = len(got) // 2
        at = np.cumsum(_unpack(at))
        counts[at], numbers[at] = got[:half], got[half:]
    return counts, numbers[:-1]


def _opened(left: pd.DataFrame) -> tuple[object, Block]:
    r = next(left.itertuples())
    return r, Block.of(None, list(r.held), r.sizes, r.tokens)


def _dealt(keys: np.ndarray, shards: int) -> tuple[np.ndarray, np.ndarray]:
    """The order of keys by shard, and where each shard begins in it."""
    shard = (_mix(keys) % np.uint64(shards)).astype(np.int64)
    order = np.argsort(shard, kind="stable")
    return order, np.searchsorted(shard[order], np.arange(shards + 1))


def _pair_parts(shards: int, numbers_end: int, total: int, distinct: int, train_docs: int):
    def run(left: pd.DataFrame, right: pd.DataFrame) -> pd.DataFrame:
        """A block's pairs for each shard: their counts, the words' add-one levels, and the contexts' counts."""
        r, block = _opened(left)
        counts, numbers = _named(block, right, train_docs)
        context, word, _ = block.laid_out()
        keys, at, doc = block.pairs(numbers)
        own = np.bincount(at[~block.held[doc]], minlength=len(keys))
        single, above = np.zeros(len(keys), np.uint8), np.zeros(len(keys), np.int64)
        single[at] = quantise((counts + 1) / (total + distinct + 1))[word]
        above[at] = counts[context]
        order, cuts = _dealt(keys, shards)
        out = []
        for k in np.flatnonzero(np.diff(cuts)).tolist():
            part = order[cuts[k] : cuts[k + 1]]
            blobs = zlib.compress(own[part].astype(np.uint32).tobytes(), 1), zlib.compress(single[part].tobytes(), 1)
            # On their way keys have no gap between context and word, which spares a third of their bytes.
            tight = (keys[part] >> np.uint64(32)) * np.uint64(numbers_end) + (keys[part] & np.uint64(0xFFFFFFFF))
            out.append((k, r.block, EliasFano.encode(tight).to_bytes(), *blobs, _pack(above[part][starts(keys[part])])))
        return pd.DataFrame(out, columns=["shard", "block", "keys", "counts", "singles", "above"])

    return run


def _trie_answers(numbers_end: int, total: int, distinct: int, prior: float):
    def run(rows: pd.DataFrame) -> pd.DataFrame:
        """Build a shard's trie, map its file and answer each block's keys in their order."""
        tight = [np.divmod(EliasFano.view(np.frombuffer(k, np.uint8))[0].decode(), np.uint64(numbers_end)) for k in rows["keys"]]
        asked = [a << np.uint64(32) | b for a, b in tight]
        read = lambda name, kind: np.concatenate([np.frombuffer(zlib.decompress(c), kind) for c in rows[name]])
        counts, singles = read("counts", np.uint32).astype(np.int64), read("singles", np.uint8)
        runs = [(k, starts(k)) for k in asked]
        above = np.concatenate([np.repeat(_unpack(a), np.diff(np.append(f, len(k)))) for a, (k, f) in zip(rows["above"], runs)])
        every = np.concatenate(asked)
        seen = np.flatnonzero(counts > 0)
        order = seen[np.argsort(every[seen], kind="stable")]
        every, counts = every[order], counts[order]
        first = np.flatnonzero(np.append(True, every[1:] != every[:-1])) if len(every) else np.zeros(0, int)
        sums = np.add.reduceat(counts, first) if len(first) else counts
        keys, single, context = every[first], restore(singles[order][first]), above[order][first]
        smooth = np.minimum((sums + prior * single) / (context + prior), 1.0)
        f = context[starts(keys)]
        built = Trie.build(keys, quantise(smooth), quantise((f + 1) / (total + distinct + 1)), quantise(prior / (f + prior)))
        file, path = tempfile.mkstemp(suffix=".trie")
        os.close(file)
        try:
            built.save(path)
            trie = Trie.open(path)
            answers = [zlib.compress(trie.lookup(k).tobytes(), 1) for k in asked]
        finally:
            os.unlink(path)
        return pd.DataFrame({"block": rows["block"], "shard": rows["shard"], "answer": answers})

    return run


def _scores(shards: int, total: int, distinct: int, train_docs: int, prior: float):
    def run(left: pd.DataFrame, right: pd.DataFrame) -> pd.DataFrame:
        r, block = _opened(left)
        single_rows = right["shard"].isna()
        counts, numbers = _named(block, right[single_rows], train_docs)
        keys, at, doc = block.pairs(numbers)
        order, cuts = _dealt(keys, shards)
        codes = np.zeros(len(keys), np.uint8)
        for k, answer in zip(right["shard"][~single_rows].astype(int), right["answer"][~single_rows]):
            codes[order[cuts[k] : cuts[k + 1]]] = np.frombuffer(zlib.decompress(answer), np.uint8)
        context, word, _ = block.laid_out()
        single = (counts + 1) / (total + distinct + 1)
        # What the trie lacks backs off to the word alone.
        p = np.where(codes[at] > 0, restore(codes)[at], prior / (counts[context] + prior) * single[word])
        n = len(block.sizes)
        add = lambda x: np.bincount(doc, weights=x, minlength=n)
        return pd.DataFrame(
            {
                "doc_id": pd.array(list(r.doc_ids), "Int64"), "held_out": block.held, "n_tokens": block.sizes + 1,
                "n_known": add(counts[word] > 0).astype(np.int64), "train_tokens": total,
                "base_score": add(np.log10(single)[word]), "score": add(np.log10(p)),
            }
        )

    return run


def _counted(words: DataFrame, shards: int, tasks: int) -> DataFrame:
    """Each block's words with corpus counts and numbers, from the shard of each word."""
    parts = words.mapInPandas(_word_parts(shards), "shard long, block long, at binary, words binary, counts binary")
    shape = "block long, at binary, answer binary, known long, most long"
    return parts.repartition(tasks, "shard").groupBy("shard").applyInPandas(_sum_words(shards), shape)


def _looked_up(bare: DataFrame, counted: DataFrame, shards: int, tasks: int, numbers: int, *model: float) -> DataFrame:
    """Each block's pairs with codes, from the trie of each shard; ``model`` is total, distinct, train_docs and prior."""
    total, distinct, train_docs, prior = model
    parts = bare.groupBy("block").cogroup(counted.groupBy("block")).applyInPandas(
        _pair_parts(shards, numbers, total, distinct, train_docs), "shard long, block long, keys binary, counts binary, singles binary, above binary"
    )
    return parts.repartition(tasks, "shard").groupBy("shard").applyInPandas(_trie_answers(numbers, total, distinct, prior), "block long, shard long, answer binary")


def score(docs: DataFrame, block_tokens: int = BLOCK_TOKENS, prior: float = PRIOR) -> DataFrame:
    """(doc_id, held_out, n_tokens, n_known, train_tokens, base_score, score) of each row.

    Words are runs without ASCII white space, A-Z lower-cased; each text ends in one end token. Rows whose
    crc32(doc_id as text) mod 7 is 2 are held out, all others (null ids too) teach. ``base_score`` is the add-one unigram
    score. ``score`` sums log10 of (f(u, w) + prior * p(w)) / (f(u) + prior), where p is the add-one level and f are
    trained counts; of a trained pair the trie holds this probability in 8 bits (within 6 % of the exact one). Pairs that
    training lacks back off to prior * p(w) / (f(u) + prior). Null and empty texts hold the end token only; repeated rows
    count as often as they appear; an empty table gives no rows. Words have exact numbers, so no two share a count.
    """
    spark, scratch = docs.sparkSession, Scratch(docs.sparkSession)
    held = scratch.table(blocks(docs, block_tokens), "blocks")
    n, total, train_docs = held.agg(F.count("*"), F.sum("train_tokens"), F.sum("train_docs")).first()
    total, train_docs = int(total or 0), int(train_docs or 0)
    shards = n // BLOCKS_A_SHARD + 1
    # A shard is a task, so that tasks keep their size when the input grows.
    tasks = max(shards, int(spark.conf.get("spark.sql.shuffle.partitions")))
    words = held.select("block", "words", "held", "sizes", "tokens")
    counted = scratch.table(_counted(words, shards, tasks), "words")
    known, most = counted.agg(F.sum("known"), F.max("most")).first()
    # The words' texts are needed no more: numbers stay.
    bare = scratch.table(held.select("block", "doc_ids", "held", "sizes", "tokens"), "numbers")
    scratch.drop("blocks")
    distinct, numbers = int(known or 0) + (train_docs > 0), int(most or 0) + 1
    release(spark)
    looked_up = _looked_up(bare, counted, shards, tasks, numbers, total, distinct, train_docs, prior)
    looked_up = scratch.table(looked_up, "pairs")
    release(spark)
    answers = counted.select("block", F.lit(None).cast("long").alias("shard"), "at", "answer")
    answers = answers.unionByName(looked_up.withColumn("at", F.lit(None).cast("binary")))
    out = bare.groupBy("block").cogroup(answers.groupBy("block")).applyInPandas(
        _scores(shards, total, distinct, train_docs, prior),
        "doc_id long, held_out boolean, n_tokens long, n_known long, train_tokens long, base_score double, score double",
    )
    out = table(out, "scores")
    scratch.drop()
    return out
