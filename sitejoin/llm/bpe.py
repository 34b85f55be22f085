"""Byte-pair encoding and decoding with a pair occurrence index.

The words that a batch brings anew are laid out in one array. An index maps each mergeable pair to all its positions;
active ranks are taken in ascending order and every merge updates the lists of the two pairs it destroys and creates.
"""

from __future__ import annotations

import hashlib
import heapq
import json
import re
import unicodedata
from collections.abc import Iterator

import numpy as np
import pyarrow as pa
import pyarrow.compute as pc
import regex
from pyspark.sql import DataFrame
from pyspark.sql import functions as F

from sitejoin.llm.common import by_value

by_value(__name__)

#: Words whose pieces a task keeps; beyond it the store is emptied. It bounds memory and changes no result.
CACHE_WORDS = 200_000
#: Bytes of texts that are laid out at a time; a longer text is a slice of its own.
SLICE_CHARS = 2_000_000
SPACE = r"\t-\r\x20\x85\xa0  -     　"

#: The split pattern on lower-case ASCII.
ASCII_SPLIT = re.compile(r"'s|'t|'re|'ve|'m|'ll|'d|[a-z]+|[0-9]|[^\t-\r a-z0-9]+")


def byte_alphabet() -> list[str]:
    """The printable character for each byte: itself where it is printable, else the next code point from 256 on."""
    printable = {*range(0x21, 0x7F), *range(0xA1, 0xAD), *range(0xAE, 0x100)}
    spare = iter(range(256, 512))
    return [chr(b if b in printable else next(spare)) for b in range(256)]


class WordBpe:
    """The encoder of a lower-casing vocabulary with word ends, from its tokenizer file's text."""

    def __init__(self, spec: str):
        d = json.loads(spec)
        model, added = d["model"], d["added_tokens"]
        self.end = model["end_of_word_suffix"]
        self.vocab = model["vocab"] | {a["content"]: a["id"] for a in added}
        self.tokens = {i: t for t, i in self.vocab.items()}
        ids = self.vocab
        pairs = [m.split(" ") if isinstance(m, str) else m for m in model["merges"]]
        self.rules = [(ids[a], ids[b], ids[a + b]) for a, b in pairs]
        key = np.array([(a << 20) | b for a, b, _ in self.rules])
        self.rank_of = np.argsort(key, kind="stable")
        self.keys = key[self.rank_of]
        alphabet = byte_alphabet()
        self.inner = np.array([ids[c] for c in alphabet])
        self.final = np.array([ids[c + self.end] for c in alphabet])
        self.digits = {i: str(i) for i in self.tokens}
        marks = sorted((a["content"] for a in added), key=len, reverse=True)
        self.marks = regex.compile("|".join(map(regex.escape, marks))) if marks else None
        #: Fixed value: the vocabulary's own split pattern, with its white space spelled out.
        self.split = regex.compile(rf"'s|'t|'re|'ve|'m|'ll|'d|[\p{{L}}]+|[\p{{N}}]|[^{SPACE}\p{{L}}\p{{N}}]+")
        #: A word's ids as 32-bit integers.
        self.known: dict[str, bytes] = {}

    def words(self, text: str) -> list[str]:
        """Normalised pre-tokens; the strings of special tokens stand for themselves, as bare ids' texts."""
        if not self.marks or not (found := list(self.marks.finditer(text))):
            return self._plain(text)
        out, at = [], 0
        for m in found:
            out += self._plain(text[at : m.start()])
            out.append(f"\0{m[0]}")
            at = m.end()
        return out + self._plain(text[at:])

    def _plain(self, text: str) -> list[str]:
        if text.isascii():
            return ASCII_SPLIT.findall(text.lower())
        text = unicodedata.normalize("NFC", text).replace("Σ", "σ")
        return self.split.findall(text.lower())

    def learn(self, words: set[str]) -> None:
        """Encode the words that are new, all at once through the pair occurrence index."""
        vocab, known = self.vocab, self.known
        new = []
        for w in words.difference(known):
            if w[0] == "\0" and w[1:] in vocab:
                known[w] = np.int32(vocab[w[1:]]).tobytes()
            else:
                new.append(w)
        if not new:
            return
        raw = "\n".join(new).encode()
        codes = np.frombuffer(raw, np.uint8)
        word = np.cumsum(codes == 10)
        last = np.append(codes[1:] == 10, True)
        at = np.flatnonzero(codes != 10)
        sym = np.where(last, self.final[codes], self.inner[codes])[at]
        word = word[at]
        sym = self._merge(sym.astype(np.int64), word)
        left = np.flatnonzero(sym >= 0)
        ids = sym[left].astype(np.int32).tobytes()
        ends = (np.cumsum(np.bincount(word[left], minlength=len(new))) * 4).tolist()
        a = 0
        for w, b in zip(new, ends):
            known[w] = ids[a:b]
            a = b

    def _ranks(self, sym: np.ndarray, i: np.ndarray, j: np.ndarray) -> np.ndarray:
        """Rank of the pair at each position, or -1."""
        key = (sym[i] << 20) | sym[j]
        k = np.searchsorted(self.keys, key)
        k[k == len(self.keys)] = 0
        return np.where(self.keys[k] == key, self.rank_of[k], -1)

    def _merge(self, sym: np.ndarray, word: np.ndarray) -> np.ndarray:
        """Symbols after all merges; swallowed positions hold -1.

        A pass takes the lowest active rank at the leftmost of its positions in each word, as words don't depend on
        each other. What it leaves or creates is active again, so a lower rank that a merge brings up goes first.
        """
        n = len(sym)
        after, before = np.arange(1, n + 1), np.arange(-1, n - 1)
        border = np.flatnonzero(word[1:] != word[:-1])
        after[border] = -1
        before[border + 1] = -1
        after[-1:] = -1
        index: dict[int, list[np.ndarray]] = {}
        active: list[int] = []

        def enter(spots: np.ndarray, follow: np.ndarray) -> None:
            rank = self._ranks(sym, spots, follow)
            spots, rank = spots[rank >= 0], rank[rank >= 0]
            if not len(rank):
                return
            order = np.argsort(rank, kind="stable")
            spots, rank = spots[order], rank[order]
            cuts = [0, *(np.flatnonzero(rank[1:] != rank[:-1]) + 1).tolist(), len(rank)]
            for a, b, r in zip(cuts, cuts[1:], rank[cuts[:-1]].tolist()):
                if r in index:
                    index[r].append(spots[a:b])
                else:
                    index[r] = [spots[a:b]]
                    heapq.heappush(active, r)

        start = np.flatnonzero(after >= 0)
        enter(start, after[start])
        while active:
            rank = heapq.heappop(active)
            left, right, made = self.rules[rank]
            spots = index.pop(rank)
            p = spots[0] if len(spots) == 1 else np.unique(np.concatenate(spots))
            j = after[p]
            good = (sym[p] == left) & (j >= 0) & (sym[j] == right)
            p, j = p[good], j[good]
            if not len(p):
                continue
            if len(p) > 1 and (again := word[p[1:]] == word[p[:-1]]).any():
                again = np.append(False, again)
                index[rank] = [p[again]]
                heapq.heappush(active, rank)
                p, j = p[~again], j[~again]
            sym[p], sym[j] = made, -1
            h, g = after[j], before[p]
            after[p] = h
            ahead, behind = h >= 0, g >= 0
            before[h[ahead]] = p[ahead]
            enter(np.concatenate([g[behind], p[ahead]]), np.concatenate([p[behind], h[ahead]]))
        return sym

    def encode(self, texts: list[str]) -> list[list[int]]:
        """Ids of each text."""
        return [ids.tolist() for ids in self.rows(texts)]

    def rows(self, texts: list[str]) -> Iterator[np.ndarray]:
        """Ids of each text."""
        split = [self.words(t) for t in texts]
        if len(self.known) > CACHE_WORDS:
            self.known.clear()
        self.learn(set().union(*split))
        for ws in split:
            yield np.frombuffer(b"".join(map(self.known.__getitem__, ws)), np.int32)

    def decimals(self, ids: list[int]) -> str:
        return " ".join([*map(self.digits.__getitem__, ids)])

    def decode(self, ids: list[int]) -> str:
        """Texts of the tokens joined by blanks, as the file names no decoder."""
        return " ".join([t for t in map(self.tokens.get, ids) if t is not None])


def read_spec(path: str) -> str:
    """The tokenizer file's text, read on the driver."""
    with open(path, encoding="utf-8") as f:
        return f.read()


def encode(docs: DataFrame, spec: str, fields: tuple[str, ...] = ("ids", "n_tokens", "ids_sha256", "decoded_sha256", "decoded")) -> DataFrame:
    """(doc_id, and what ``fields`` name) of each row: token ids, their number, the SHA-256 of their decimals joined by
    blanks, the text that decoding the ids gives and its SHA-256.

    Null and empty texts have no ids and decode to the empty text. Rows are handled one by one: repeated rows repeat,
    an empty table gives none, and further columns are ignored. ``spec`` is the text of a tokenizer file of 2 MB, which
    is sent to each executor once.
    """
    shared = docs.sparkSession.sparkContext.broadcast(spec)
    types = {"ids": "array<int>", "n_tokens": "long", "ids_sha256": "string", "decoded_sha256": "string", "decoded": "string"}

    kinds = {"ids": pa.list_(pa.int32()), "n_tokens": pa.int64()}

    def run(batches: Iterator[pa.RecordBatch]) -> Iterator[pa.RecordBatch]:
        bpe, sha = WordBpe(shared.value), hashlib.sha256
        for b in batches:
            texts, at = b.column("text"), 0
            sizes = np.cumsum(pc.fill_null(pc.binary_length(texts), 0).to_numpy(zero_copy_only=False))
            while at < len(texts):  # strings are made for one slice at a time
                upto = int(np.searchsorted(sizes, (sizes[at - 1] if at else 0) + SLICE_CHARS)) + 1
                part = [t or "" for t in texts.slice(at, upto - at).to_pylist()]
                out: dict[str, list] = {f: [] for f in fields}
                for ids in bpe.rows(part):
                    numbers = ids.tolist()
                    text = bpe.decode(numbers)
                    for f, column in out.items():
                        column.append(
                            ids if f == "ids" else len(numbers) if f == "n_tokens" else text if f == "decoded"
                            else sha((bpe.decimals(numbers) if f == "ids_sha256" else text).encode()).hexdigest()
                        )
                made = [pa.array(column, kinds.get(f, pa.string())) for f, column in out.items()]
                yield pa.RecordBatch.from_arrays([*made, b.column("doc_id").slice(at, upto - at)], [*fields, "doc_id"])
                at = upto

    shape = "".join(f"{f} {types[f]}, " for f in fields)
    return docs.select(F.col("doc_id").cast("bigint"), "text").mapInArrow(run, f"{shape}doc_id long").select("doc_id", *fields)


def digests(docs: DataFrame, spec: str) -> DataFrame:
    """(doc_id, n_tokens, ids_sha256, decoded_sha256) of what ``encode`` gives, without carrying the ids."""
    return encode(docs, spec, ("n_tokens", "ids_sha256", "decoded_sha256"))
