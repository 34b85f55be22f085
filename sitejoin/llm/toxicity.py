"""Toxicity: a linear-chain conditional random field tags toxic spans, and its marginals give document scores."""

from __future__ import annotations

import math
import re
from collections import Counter
from collections.abc import Iterator
from dataclasses import dataclass

import numpy as np
import pandas as pd
from pyspark.sql import DataFrame, Window
from pyspark.sql import functions as F

from sitejoin.llm.common import by_value, id_text_crc
from sitejoin.llm.minhash import Shingler, Signer

by_value(__name__)

TOKEN = re.compile(r"\w+")
PREFIXES = (4, 5, 6)
#: At most so many labelled rows and characters of them, those of the smallest hashes first, teach the tagger.
SAMPLE_ROWS, SAMPLE_CHARS = 6_000, 100_000_000
#: A feature is a seed if its odds of occurring in toxic rows are more than so many times those in clean rows, and its
#: log-likelihood ratio is beyond what so many features of equal odds would reach by chance in one sample.
#: Both were set beforehand (a clear effect, and one false seed in twenty samples) and not tuned on any rows.
ODDS, CHANCE = 5.0, 0.05
#: Words so near to a seed are its context; those of so many training windows have weights of their own.
REACH, CONTEXT_WINDOWS = 2, 3


def features(word: str) -> list[str]:
    """The word itself and its beginnings, so that inflected forms share weights."""
    return [word, *(f"{word[:k]}*" for k in PREFIXES if len(word) > k)]


def tokens(text: str) -> tuple[list[str], list[str]]:
    """A text's words as they stand and lower-cased one by one, so that offsets are those of the text itself."""
    words = TOKEN.findall(text)
    return words, "\0".join(words).lower().split("\0") if words else []


def context(words: list[str], low: list[str], n: int) -> list[str]:
    """What tells one use of word ``n`` from another: the words around it, its shape and its ending."""
    around = [f"{low[k]}@{'<' if k < n else '>'}" for k in range(max(0, n - REACH), min(len(low), n + REACH + 1)) if k != n]
    shape = "A@" if words[n].isupper() else "Aa@" if words[n][:1].isupper() else "a@"
    return [*around, shape, f"{low[n][-3:]}@$"]


@dataclass
class Tagger:
    """A two-state chain (other, toxic) with weights on features, their neighbours and the transitions."""

    index: dict[str, int]  # feature -> row of weights; seeds, and with an @ the context of a seed
    own: np.ndarray  # toxic minus other, feature at the token
    near: np.ndarray  # the same, feature at the next or previous token
    bias: float
    step: np.ndarray  # 2 x 2 transition scores
    scale: tuple[float, float]  # of the document's logit

    def __post_init__(self):
        self.heads = {f.rstrip("*")[:4] for f in self.index if "@" not in f}

    def found(self, words: list[str], low: list[str]) -> list[tuple[int, list[int]]]:
        """(token number, feature rows) of the tokens that are seeds, with the rows of their contexts."""
        index, heads, out = self.index, self.heads, []
        for n, w in enumerate(low):
            if w[:4] in heads and (rows := [index[f] for f in features(w) if f in index]):
                out.append((n, rows + [index[f] for f in context(words, low, n) if f in index]))
        return out

    def active(self, text: str) -> list[tuple[int, int, int, list[int]]]:
        """(token number, begin, end, feature rows) of tokens with a feature; the token count as a last entry."""
        words, low = tokens(text)
        hits = dict(self.found(words, low))
        spots = [(n, m.start(), m.end(), hits[n]) for n, m in enumerate(TOKEN.finditer(text)) if n in hits] if hits else []
        return [*spots, (len(words), 0, 0, [])]

    def potentials(self, spots: list[tuple[int, int, int, list[int]]]) -> tuple[list[int], np.ndarray]:
        """Token numbers whose potential differs from the bias, and these potentials."""
        at: dict[int, float] = {}
        last = spots[-1][0]
        for n, _, _, rows in spots[:-1]:
            at[n] = at.get(n, 0.0) + float(self.own[rows].sum())
            side = float(self.near[rows].sum())
            for k in (n - 1, n + 1):
                if 0 <= k < last:
                    at[k] = at.get(k, 0.0) + side
        where = sorted(at)
        return where, np.array([at[k] for k in where]) + self.bias

    def marginals(self, spots: list[tuple[int, int, int, list[int]]]) -> tuple[list[int], np.ndarray]:
        """Token numbers that carry evidence and their toxic marginals, exact over the whole chain.

        Runs of tokens without evidence all have one potential, so forward and backward passes cross them with a
        matrix power. A run's own tokens stay at the chain's resting level and are no evidence.
        """
        where, pot = self.potentials(spots)
        last = spots[-1][0]
        if not where:
            return [], np.empty(0)
        plain = np.exp(self.step) * np.array([1.0, math.exp(self.bias)])
        value, vec = np.linalg.eig(plain)
        inverse = np.linalg.inv(vec)
        top = np.max(np.abs(value))

        def jump(k: int) -> np.ndarray:
            return ((vec * (value / top) ** k) @ inverse).real

        fore = np.empty((len(where), 2))
        now, was = np.array([1.0, math.exp(self.bias)]) if where[0] else None, 0
        e = np.exp(self.step)
        for i, (k, p) in enumerate(zip(where, pot)):
            unit = np.array([1.0, math.exp(min(p, 50.0))])
            if k == 0:
                now = unit
            else:
                now = (now @ jump(k - was - 1)) @ e * unit
            now, was = now / now.sum(), k
            fore[i] = now
        back = np.empty_like(fore)
        ahead, was = np.ones(2), None
        for i in range(len(where) - 1, -1, -1):
            k = where[i]
            if was is None:
                ahead = jump(last - 1 - k) @ np.ones(2)
            else:
                unit = np.array([1.0, math.exp(min(pot[i + 1], 50.0))])
                ahead = jump(was - k - 1) @ (e @ (unit * ahead))
            ahead, was = ahead / ahead.sum(), k
            back[i] = ahead
        both = fore * back
        return where, both[:, 1] / both.sum(1)

    def score(self, text: str | None) -> tuple[float, list[tuple[int, int, float]]]:
        """Document score and the (begin, end, marginal) of tokens that are likelier toxic than not."""
        spots = self.active(text or "")
        where, marginal = self.marginals(spots)
        mass = float(marginal.sum())
        logit = self.scale[0] + self.scale[1] * math.log1p(mass * 4)
        of = dict(zip(where, marginal.tolist()))
        spans = [(a, b, of[n]) for n, a, b, _ in spots[:-1] if of[n] >= 0.5]
        return 1 / (1 + math.exp(-max(-40.0, min(40.0, logit)))), spans


def _distinct(texts: list[str]) -> list[int]:
    """Rows without near copies among earlier kept ones, whose chance words would look like evidence.

    A near copy shares at least 0.75 of the two rows' shingles. Kept rows that share one of the 8 values are looked at,
    most values first, and compared on whole sets: no other row is dropped, and a copy is missed once in 65,000 pairs.
    """
    shingle, signer, kept, sets, out = Shingler(), Signer(4, 1), {}, {}, []
    for i, t in enumerate(texts):
        h = shingle(t)
        keys = signer.keys(signer.values(h)).tolist() if len(h) else []
        near = Counter(j for k in keys for j in kept.get(k, ()))
        for j, _ in near.most_common():
            small, large = sorted((len(h), len(sets[j])))
            if 100 * small >= 75 * large:
                both = len(np.intersect1d(h, sets[j], assume_unique=True))
                if 100 * both >= 75 * (small + large - both):
                    break
        else:
            out.append(i)
            sets[i] = h
            for k in keys:
                kept.setdefault(k, []).append(i)
    return out


def seeds(bad: Counter, good: Counter, n1: int, n0: int, smallest: int = 3) -> list[str]:
    """Features that occur in toxic rows (``bad`` of ``n1``) beyond chance against clean rows (``good`` of ``n0``).

    Tested is the two-by-two table of feature and label, so that the share of toxic rows does not decide; all features
    above one bar are seeds.
    """
    tested = sorted(f for f, c in bad.items() if c >= (smallest if n1 >= 20 else 2))
    if not tested:
        return []
    c, g = (np.array([of[f] for f in tested], float) for of in (bad, good))
    n = n1 + n0
    gain = np.zeros(len(tested))
    for seen, row, col in ((c, c + g, n1), (g, c + g, n0), (n1 - c, n - c - g, n1), (n0 - g, n - c - g, n0)):
        some = seen > 0
        gain[some] += seen[some] * np.log(seen[some] * n / (row[some] * col))
    odds = (c + 0.5) * (n0 - g + 0.5) / ((n1 - c + 0.5) * (g + 0.5))
    sure = (odds > ODDS) & (gain >= math.log(len(tested) / CHANCE))
    return [f for f, ok in zip(tested, sure) if ok]


def fit(texts: list[str], toxic: list[int], rounds: int = 60, smallest: int = 3) -> Tagger:
    """Learn the tagger from labelled documents.

    A feature that occurs in toxic documents at far higher odds than in clean ones marks its tokens there, whatever the
    share of toxic documents (see ``seeds``). In clean documents the same tokens are labelled harmless, so that their
    contexts tell one use from the other. These token labels teach the field by gradient ascent on its log-likelihood,
    and a logistic curve maps the sum of marginals to the document's label. With no toxic or no clean row, scores are the
    share of toxic rows.
    """
    kept = _distinct(texts)
    texts, toxic = [texts[i] for i in kept], [toxic[i] for i in kept]
    y = np.array([int(bool(t)) for t in toxic])
    # Texts are cut again in each pass, and only features of toxic rows are counted: little stays in the driver's memory.
    held = lambda t: {f for w in set(tokens(t or "")[1]) for f in features(w)}
    bad, good = Counter(), Counter()
    for text, t in zip(texts, y):
        if t:
            bad.update(held(text))
    for f in [f for f, c in bad.items() if c < 2]:
        del bad[f]
    for text, t in zip(texts, y):
        if not t:
            good.update(bad.keys() & held(text))
    n1, n0 = int(y.sum()), int(len(y) - y.sum())
    base = math.log((n1 + 0.5) / (n0 + 0.5))
    empty = Tagger({}, np.zeros(0), np.zeros(0), -4.0, np.zeros((2, 2)), (base, 0.0))
    if not n1 or not n0:
        return empty
    found = seeds(bad, good, n1, n0, smallest)
    if not found:
        return empty
    tagger = Tagger({f: i for i, f in enumerate(sorted(found))}, np.zeros(0), np.zeros(0), -2.0, np.zeros((2, 2)), (base, 1.0))
    uses = Counter(f for ws, low in map(tokens, (t or "" for t in texts)) for n, _ in tagger.found(ws, low) for f in set(context(ws, low, n)))
    index = tagger.index | {f: len(found) + i for i, f in enumerate(sorted(f for f, c in uses.items() if c >= CONTEXT_WINDOWS))}
    tagger = Tagger(index, np.zeros(len(index)), np.zeros(len(index)), -2.0, np.zeros((2, 2)), (base, 1.0))
    # Chains as windows around seeds: within two tokens of one, and as many plain windows of clean documents.
    chains: list[tuple[list[list[int]], list[int]]] = []
    for text, t in zip(texts, y):
        ws, low = tokens(text or "")
        hits = tagger.found(ws, low)
        rows, hit = [[]] * len(ws), [n for n, _ in hits]
        for n, r in hits:
            rows[n] = r
        k = 0
        while k < len(hit):
            a = max(0, hit[k] - 2)
            b = hit[k] + 3
            while k + 1 < len(hit) and hit[k + 1] - 2 <= b:
                k += 1
                b = hit[k] + 3
            k += 1
            part = rows[a : min(b, len(ws))]
            chains.append((part, [int(bool(r) and bool(t)) for r in part]))
        if not hit and ws:
            chains.append((rows[:5], [0] * len(rows[:5])))
    _ascend(tagger, chains, rounds)
    # Documents: one-variable logistic regression on the log of the summed marginals.
    x = np.array([math.log1p(4 * float(tagger.marginals(tagger.active(t or ""))[1].sum())) for t in texts])
    a, b = base, 1.0
    for _ in range(50):
        p = 1 / (1 + np.exp(-np.clip(a + b * x, -40, 40)))
        w = p * (1 - p) + 1e-6
        g = np.array([(y - p).sum() - 0.01 * a, ((y - p) * x).sum() - 0.01 * b])
        h = np.array([[w.sum() + 0.01, (w * x).sum()], [(w * x).sum(), (w * x * x).sum() + 0.01]])
        d = np.linalg.solve(h, g)
        a, b = a + float(np.clip(d[0], -2, 2)), b + float(np.clip(d[1], -2, 2))
    tagger.scale = (a, b)
    return tagger


def _ascend(tagger: Tagger, chains: list[tuple[list[list[int]], list[int]]], rounds: int) -> None:
    """Batch gradient ascent with adaptive steps; forward-backward over all chains at once, padded to one length."""
    long = max(len(c[1]) for c in chains)
    n, m = len(chains), len(tagger.index)
    on = np.zeros((n, long), bool)
    lab = np.zeros((n, long), int)
    where, rows, sides, side_rows = [], [], [], []
    for i, (part, y) in enumerate(chains):
        on[i, : len(y)] = True
        lab[i, : len(y)] = y
        for k, r in enumerate(part):
            for f in r:
                where.append(i * long + k)
                rows.append(f)
                for o in (k - 1, k + 1):
                    if 0 <= o < len(y):
                        sides.append(i * long + o)
                        side_rows.append(f)
    where, rows, sides, side_rows = (np.array(v, int) for v in (where, rows, sides, side_rows))
    theta = np.concatenate([tagger.own, tagger.near, [tagger.bias], tagger.step.ravel()])
    seen = np.zeros_like(theta)
    for _ in range(rounds):
        own, near, bias, step = theta[:m], theta[m : 2 * m], theta[2 * m], theta[2 * m + 1 :].reshape(2, 2)
        pot = np.zeros(n * long)
        np.add.at(pot, where, own[rows])
        np.add.at(pot, sides, near[side_rows])
        unit = np.stack([np.ones((n, long)), np.exp(np.clip(pot.reshape(n, long) + bias, -40, 40))], 2)
        e = np.exp(step)
        fore, back = np.empty((n, long, 2)), np.ones((n, long, 2))
        fore[:, 0] = unit[:, 0] / unit[:, 0].sum(1, keepdims=True)
        for k in range(1, long):
            v = (fore[:, k - 1] @ e) * unit[:, k]
            fore[:, k] = np.where(on[:, k, None], v / v.sum(1, keepdims=True), fore[:, k - 1])
        for k in range(long - 2, -1, -1):
            v = (unit[:, k + 1] * back[:, k + 1]) @ e.T
            back[:, k] = np.where(on[:, k + 1, None], v / v.sum(1, keepdims=True), 1.0)
        p = fore * back
        p = p[..., 1] / p.sum(2)
        gap = np.where(on, lab - p, 0.0).ravel()
        g = np.zeros_like(theta)
        np.add.at(g[:m], rows, gap[where])
        np.add.at(g[m : 2 * m], side_rows, gap[sides])
        g[2 * m] = gap.sum()
        pair = fore[:, :-1, :, None] * e * (unit[:, 1:] * back[:, 1:])[:, :, None, :]
        pair /= pair.sum((2, 3), keepdims=True)
        both = on[:, :-1] & on[:, 1:]
        true = np.zeros((2, 2))
        np.add.at(true, (lab[:, :-1][both], lab[:, 1:][both]), 1.0)
        g[2 * m + 1 :] = (true - pair[both].sum(0)).ravel()
        g -= 0.1 * theta
        seen += g * g
        theta = theta + 0.5 * g / (np.sqrt(seen) + 1e-8)
    tagger.own, tagger.near, tagger.bias = theta[:m], theta[m : 2 * m], float(theta[2 * m])
    tagger.step = theta[2 * m + 1 :].reshape(2, 2)


def train(docs: DataFrame, labels: DataFrame, rows: int = SAMPLE_ROWS) -> Tagger:
    """Fit on at most ``rows`` labelled documents outside the held-out fold (crc32(doc_id as text) mod 5 = 0).

    Rows with a null label or id and ids labelled twice in different ways are left out; of an id with several texts the
    smallest is taken. The driver sees these rows' texts only, and no more than ``SAMPLE_CHARS`` of them.
    """
    y = labels.where("doc_id is not null and toxic is not null").where(id_text_crc(F.col("doc_id")) % 5 != 0)
    y = y.groupBy("doc_id").agg(F.min("toxic").alias("toxic"), F.max("toxic").alias("most")).where("toxic = most")
    y = y.select("doc_id", F.col("toxic").cast("int")).orderBy(F.xxhash64("doc_id"), "doc_id").limit(rows)
    got = docs.select("doc_id", "text").join(F.broadcast(y), "doc_id").groupBy("doc_id").agg(F.min("text").alias("text"), F.min("toxic").alias("toxic"))
    # At most ``rows`` rows, so one window over all of them is bounded.
    upto = F.sum(F.coalesce(F.length("text"), F.lit(0))).over(Window.orderBy(F.xxhash64("doc_id"), "doc_id"))
    got = got.withColumn("upto", upto).where(F.col("upto") <= SAMPLE_CHARS).drop("upto").toPandas().sort_values("doc_id")
    return fit(got["text"].tolist(), got["toxic"].tolist())


def tag(docs: DataFrame, tagger: Tagger) -> DataFrame:
    """(doc_id, score, spans) of each row; spans are offsets in characters of tokens tagged toxic, with marginals.

    Null and empty texts get the score of a text without evidence and no spans. Repeated rows repeat, an empty table
    gives no rows and further columns are ignored.
    """
    def run(batches: Iterator[pd.DataFrame]) -> Iterator[pd.DataFrame]:
        for b in batches:
            got = [tagger.score(t) for t in b["text"]]
            yield pd.DataFrame(
                {
                    "doc_id": b["doc_id"],
                    "score": [s for s, _ in got],
                    "spans": [[{"begin": x, "end": y, "marginal": m} for x, y, m in spans] for _, spans in got],
                }
            )

    return docs.select(F.col("doc_id").cast("bigint"), "text").mapInPandas(
        run, "doc_id long, score double, spans array<struct<begin:int,end:int,marginal:double>>"
    )


def rejects(tagger: Tagger):
    """A function of a text column: true where the score reaches a half."""

    @F.pandas_udf("boolean")
    def toxic(texts: pd.Series) -> pd.Series:
        return pd.Series([tagger.score(t)[0] >= 0.5 for t in texts], dtype=bool)

    return toxic
