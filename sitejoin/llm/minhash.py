"""Near-duplicate detection with min-max hashing.

Every permutation yields two signature values, the smallest and the largest hash of the set. Each equals its counterpart
in another document with a probability of the Jaccard similarity, so both are unbiased and half as many hash evaluations
are needed. Bands of five values nominate pairs; links are confirmed on whole shingle sets.

Texts are cut into shingles twice: once for signatures, once for the sets of rows that have a candidate. What moves
between tasks until then are ids and sketches of 16 bits a value.
"""

from __future__ import annotations

from collections.abc import Iterator

import numpy as np
import pandas as pd
import xxhash
from pyspark.sql import Column, DataFrame, Window
from pyspark.sql import functions as F
from pyspark.sql.types import DoubleType

from sitejoin.llm.common import Scratch, by_value, release
from sitejoin.llm.graph import connected_components

by_value(__name__)
WIDTH, PERMUTATIONS, ROWS, PERCENT, SEED = 5, 100, 5, 75, 20_240_229
#: Signatures of 200 values that agree in less than this share are not from sets of similarity 0.75 (eight deviations).
AGREE = 0.5
CACHE_WORDS = 100_000
#: Rows of a tile and of a run of one centre's members, and bytes of their sets.
TILE, TILE_BYTES = 512, 1 << 24
#: Another round of centres follows while tiles would copy the rows of open buckets more often than this, up to so many rounds.
COPIES, STAR_ROUNDS = 4, 6


def _mix(x: np.ndarray) -> np.ndarray:
    x = (x ^ (x >> np.uint64(31))) * np.uint64(0x9E3779B97F4A7C15)
    return x ^ (x >> np.uint64(29))


class Shingler:
    """Sets of distinct shingles of a text as sorted 64-bit hashes."""

    def __init__(self, width: int = WIDTH):
        self.width, self.words = width, {}

    def __call__(self, text: str | None) -> np.ndarray:
        words = text.encode().lower().split() if text else []
        if not words:
            return np.empty(0, np.uint64)
        known = self.words
        if len(known) > CACHE_WORDS:
            known.clear()
        for w in set(words):
            if w not in known:
                known[w] = xxhash.xxh3_64_intdigest(w)
        h = np.fromiter(map(known.__getitem__, words), np.uint64, len(words))
        k = min(self.width, len(words))
        out = np.full(len(h) - k + 1, k, np.uint64)
        for i in range(k):
            out = _mix(out ^ h[i : i + len(out)])
        return np.unique(out)


class Signer:
    """Min-max signatures, their band keys and a 16-bit sketch of each value."""

    def __init__(self, permutations: int = PERMUTATIONS, rows: int = ROWS, seed: int = SEED):
        rng = np.random.default_rng(seed)
        draw = lambda: rng.integers(0, 2**64, (permutations, 1), np.uint64)
        self.a, self.b, self.rows = draw() | np.uint64(1), draw(), rows

    def values(self, h: np.ndarray) -> np.ndarray:
        low, high = None, None
        for at in range(0, len(h), 4096):
            v = self.a * h[None, at : at + 4096] + self.b
            v ^= v >> np.uint64(32)
            a, b = v.min(1), v.max(1)
            low, high = (a, b) if low is None else (np.minimum(low, a), np.maximum(high, b))
        return np.concatenate([low, high])

    def keys(self, values: np.ndarray) -> np.ndarray:
        bands = values[: len(values) // self.rows * self.rows].reshape(-1, self.rows)
        out = np.arange(len(bands), dtype=np.uint64)
        for i in range(self.rows):
            out = _mix(out ^ bands[:, i])
        return out

    @staticmethod
    def sketch(values: np.ndarray) -> bytes:
        return _mix(values).astype(np.uint16).tobytes()


def signatures(docs: DataFrame, width: int, permutations: int, rows: int) -> DataFrame:
    """``docs`` with (n_shingles, digest, sketch) in place of the text; empty sets have a null digest and sketch."""
    kept = [f for f in docs.schema.fields if f.name != "text"]

    def sign(batches: Iterator[pd.DataFrame]) -> Iterator[pd.DataFrame]:
        shingle, signer = Shingler(width), Signer(permutations, rows)
        for batch in batches:
            out = []
            for text in batch["text"]:
                if len(h := shingle(text)):
                    out.append((len(h), xxhash.xxh3_128_digest(h.tobytes()), signer.sketch(signer.values(h))))
                else:
                    out.append((0, None, None))
            made = pd.DataFrame(out, columns=["n_shingles", "digest", "sketch"])
            yield pd.concat([batch[[f.name for f in kept]].reset_index(drop=True), made], axis=1)

    own = "".join(f"`{f.name}` {f.dataType.simpleString()}, " for f in kept)
    return docs.mapInPandas(sign, f"{own}n_shingles long, digest binary, sketch binary")


def _bands(permutations: int, rows: int) -> Column:
    """Keys of all bands of a sketch; the low byte is the band's number, so that keys of two bands never meet."""
    bands = 2 * permutations // rows
    if not 1 <= bands <= 256:
        raise ValueError("a signature needs 1 to 256 bands")
    part = f"substring(sketch, i * {2 * rows} + 1, {2 * rows})"
    return F.expr(f"transform(sequence(0, {bands - 1}), i -> shiftleft(shiftright(xxhash64(i, {part}), 8), 8) | cast(i as bigint))")


def _similar(x: bytes, y: bytes) -> bool:
    """Whether 100 * intersection >= PERCENT * union, on whole sets."""
    if 100 * min(len(x), len(y)) < PERCENT * max(len(x), len(y)):
        return False
    p, q = np.frombuffer(x, np.uint64), np.frombuffer(y, np.uint64)
    both = len(np.intersect1d(p, q, assume_unique=True))
    return 100 * both >= PERCENT * (len(p) + len(q) - both)


@F.pandas_udf(DoubleType())
def agreement(a: pd.Series, b: pd.Series) -> pd.Series:
    """Share of equal values in two sketches of one length."""
    if not len(a):
        return pd.Series([], dtype=float)
    p, q = (np.frombuffer(b"".join(s), np.uint16).reshape(len(s), -1) for s in (a, b))
    return pd.Series((p == q).mean(1))


def _runs(batches: Iterator[pd.DataFrame], by: list[str]) -> Iterator[pd.DataFrame]:
    """Whole runs of equal ``by`` from a sorted stream; no more than a batch and the run that it cuts is held."""
    rest = None
    for batch in batches:
        if not len(batch):
            continue
        if rest is not None:
            batch = pd.concat([rest, batch], ignore_index=True)
        keys = batch[by].to_numpy()
        edges = np.flatnonzero((keys[1:] != keys[:-1]).any(1)) + 1
        starts = np.concatenate([[0], edges]).tolist()
        for a, b in zip(starts, starts[1:]):
            yield batch.iloc[a:b]
        rest = batch.iloc[starts[-1] :]
    if rest is not None and len(rest):
        yield rest


def _sets(ends: DataFrame, docs: DataFrame, width: int) -> DataFrame:
    """(node, shingles) of ``ends`` (node, low_id, digest), made from the texts again, one row a node."""

    def sets(batches: Iterator[pd.DataFrame]) -> Iterator[pd.DataFrame]:
        shingle = Shingler(width)
        for batch in batches:
            made = [shingle(t).tobytes() for t in batch["text"]]
            own = [xxhash.xxh3_128_digest(h) == bytes(d) for h, d in zip(made, batch["digest"])]
            yield pd.DataFrame({"node": batch["node"], "shingles": made})[own]

    texts = docs.select(F.col("doc_id").cast("bigint").alias("low_id"), "text").join(ends, "low_id")
    return texts.select("node", "digest", "text").mapInPandas(sets, "node long, shingles binary").dropDuplicates(["node"])


def _parts(n: Column, size: Column) -> Column:
    return F.greatest(F.ceil(n / TILE), F.ceil(size / TILE_BYTES)).cast("int")


class _Run:
    """One search for links: the tables that its steps share."""

    def __init__(self, docs: DataFrame, scratch: Scratch, width: int, permutations: int, rows: int):
        self.docs, self.scratch, self.width, self.rows = docs, scratch, width, rows
        self.signed = scratch.table(signatures(docs, width, permutations, rows), "signed")
        classes = self.signed.where("n_shingles > 0 and doc_id is not null").groupBy("digest")
        classes = classes.agg(F.min("doc_id").cast("bigint").alias("low_id"), F.first("sketch").alias("sketch"), F.first("n_shingles").alias("n"))
        # Numbers are given as the table is written, so they are fixed from then on, and differ where ids repeat.
        self.nodes = scratch.table(classes.withColumn("node", F.monotonically_increasing_id()), "nodes")
        bands = self.nodes.select("node", F.explode(_bands(permutations, rows)).alias("key"))
        shared = bands.groupBy("key").agg(F.count("*").alias("n")).where("n > 1")
        # What many copies were made from shares more bands than any copy does: the most popular node is a bucket's centre.
        # A node has as many rows as bands, which bounds the window.
        weight = F.sum("n").over(Window.partitionBy("node"))
        self.buckets = scratch.table(bands.join(shared, "key").select("key", "node", weight.alias("weight")), "buckets")

    def confirmed(self, pairs: DataFrame) -> DataFrame:
        """The (centre, node) pairs that are links: sketches first, then whole sets.

        Members of a centre meet its set in runs of a bounded size, so a set is copied once for a run and not for a pair.
        """
        side = lambda c: self.nodes.select(F.col("node").alias(c), F.col("sketch").alias(f"{c}_sketch"))
        near = pairs.join(side("centre"), "centre").join(side("node"), "node")
        near = near.where(agreement("centre_sketch", "node_sketch") >= AGREE).select("centre", "node")
        near = self.scratch.table(near, "near")
        ends = near.select(F.explode(F.array("centre", "node")).alias("node")).distinct()
        sets = self.scratch.table(_sets(ends.join(self.nodes, "node").select("node", "low_id", "digest"), self.docs, self.width), "sets")
        members = near.join(sets, "node")
        size = near.join(self.nodes.select("node", "n"), "node").groupBy("centre").agg(F.count("*").alias("m"), F.sum("n").alias("size"))
        size = size.select("centre", _parts(F.col("m"), F.col("size") * 8).alias("runs"))
        members = members.join(size, "centre").select("centre", F.pmod(F.xxhash64("node"), F.col("runs")).cast("int").alias("run"), "node", "shingles")
        heads = size.select("centre", F.explode(F.sequence(F.lit(0), F.col("runs") - 1)).alias("run"))
        heads = heads.join(sets.withColumnRenamed("node", "centre"), "centre").select("centre", "run", F.col("centre").alias("node"), "shingles")
        met = members.unionByName(heads).withColumn("member", F.col("node") != F.col("centre"))
        met = met.repartition("centre", "run").sortWithinPartitions("centre", "run", "member")

        def links(batches: Iterator[pd.DataFrame]) -> Iterator[pd.DataFrame]:
            head, own = None, None
            for b in batches:
                out = []
                for centre, node, member, shingles in zip(b["centre"], b["node"], b["member"], b["shingles"]):
                    if not member:
                        head, own = centre, shingles
                    elif centre == head and _similar(own, shingles):
                        out.append((centre, node))
                yield pd.DataFrame(out, columns=["centre", "node"], dtype="int64")

        return met.mapInPandas(links, "centre long, node long")

    def labelled(self, labels: DataFrame | None, rows: DataFrame) -> DataFrame:
        """``rows`` of buckets with each node's label."""
        if labels is None:
            return rows.withColumn("label", F.col("node"))
        return rows.join(labels, "node", "left").withColumn("label", F.coalesce("label", "node"))

    def tiles(self, open_rows: DataFrame) -> DataFrame:
        """(key, top, p, q) of each open bucket: its largest component fills p tiles, its other nodes q tiles."""
        of = open_rows.groupBy("key", "label").agg(F.count("*").alias("n"))
        most = of.groupBy("key").agg(F.max(F.struct("n", "label")).alias("most"), F.sum("n").alias("n"))
        size = lambda n: F.ceil(n / TILE).cast("int")
        return most.select("key", F.col("most.label").alias("top"), F.col("most.n").alias("a"), (F.col("n") - F.col("most.n")).alias("b")).select(
            "key", "top", "a", "b", size(F.col("a")).alias("p"), size(F.col("b")).alias("q")
        )

    def rest(self, open_rows: DataFrame, tiles: DataFrame) -> DataFrame:
        """Links (u, v) between labels within the buckets that still hold several components.

        The nodes of a bucket's largest component meet only the tiles of the others, never each other. A pair is looked
        at in the first band that it shares and nowhere else. Sketches alone pass through the cells first; only nodes
        that have a near sketch there go on with their sets, and each cell gives a spanning forest of its links.
        """
        at = open_rows.join(tiles, "key").withColumn("in_top", F.col("label") == F.col("top"))
        spot = F.xxhash64("node", "key")
        at = at.withColumn("tile", F.when(F.col("in_top"), F.pmod(spot, F.col("p"))).otherwise(F.col("p") + F.pmod(spot, F.col("q"))).cast("int"))
        others = F.sequence(F.when(F.col("in_top"), F.col("p")).otherwise(F.lit(0)), F.col("p") + F.col("q") - 1)
        at = at.join(self.nodes.select("node", "sketch"), "node").withColumn("other", F.explode(others))
        at = at.select("key", F.least("tile", "other").alias("first"), F.greatest("tile", "other").alias("second"), "tile", "node", "label", "sketch")
        cell = ["key", "first", "second"]
        ordered = lambda d: d.repartition(*cell).sortWithinPartitions(*cell)
        rows, shape = self.rows, "key long, first int, second int, tile int, node long, label long, sketch binary"

        def near(batches: Iterator[pd.DataFrame]) -> Iterator[pd.DataFrame]:
            for batch in _runs(batches, cell):
                if len(own := _candidates(batch, rows)):
                    yield batch[own.any(1) | own.any(0)]

        def forest(batches: Iterator[pd.DataFrame]) -> Iterator[pd.DataFrame]:
            for batch in _runs(batches, cell):
                yield pd.DataFrame(_forest(batch, _candidates(batch, rows)), columns=["u", "v"], dtype="int64")

        found = self.scratch.table(ordered(at).mapInPandas(near, shape), "cells")
        ends = found.select("node").distinct().join(self.nodes, "node").select("node", "low_id", "digest")
        sets = self.scratch.table(_sets(ends, self.docs, self.width), "sets")
        return ordered(found.join(sets, "node")).mapInPandas(forest, "u long, v long")

    def components(self, star_rounds: int = STAR_ROUNDS) -> DataFrame:
        """(node, label) of every node that has a link."""
        scratch, tried, links, labels, open_rows = self.scratch, None, None, None, self.buckets
        for turn in range(max(1, star_rounds)):
            order = F.xxhash64("node", F.lit(turn)) if turn else -F.col("weight")
            rows = self.labelled(labels, open_rows) if turn == 0 else open_rows
            centre = rows.groupBy("key").agg(F.min(F.struct(order.alias("o"), "node", "label")).alias("c"))
            pairs = rows.join(centre, "key").where("label <> c.label").select(F.col("c.node").alias("centre"), "node").distinct()
            if tried is not None:
                known = F.least("centre", "node").alias("u"), F.greatest("centre", "node").alias("v")
                pairs = pairs.select("*", *known).join(tried, ["u", "v"], "left_anti").drop("u", "v")
            pairs = scratch.table(pairs, f"pairs{turn}")
            both = pairs.select(F.least("centre", "node").alias("u"), F.greatest("centre", "node").alias("v"))
            tried = both if tried is None else tried.unionByName(both)
            new = scratch.table(self.confirmed(pairs), f"links{turn}").select(F.col("centre").alias("u"), F.col("node").alias("v"))
            links = new if links is None else links.unionByName(new)
            labels = scratch.table(connected_components(links), f"labels{turn}")
            named = scratch.table(self.labelled(labels, self.buckets), "named")
            mixed = named.groupBy("key").agg(F.count("*").alias("n"), F.min("label").alias("low"), F.max("label").alias("high"))
            open_rows = scratch.table(named.join(mixed.where("n > 2 and low <> high").select("key"), "key"), f"open{turn}")
            tiles = scratch.table(self.tiles(open_rows), f"tiles{turn}")
            scratch.drop("near", "sets", "named", *(f"{t}{turn - 1}" for t in ("labels", "open", "tiles")))
            release(scratch.spark)
            copied = tiles.agg(F.sum(F.col("a") * F.col("q") + F.col("b") * (F.col("p") + F.col("q"))), F.sum(F.col("a") + F.col("b"))).first()
            if not copied[1]:
                return labels
            if copied[0] <= COPIES * copied[1]:
                break
        more = scratch.table(self.rest(open_rows, tiles), "links")
        scratch.drop("cells", "sets", "buckets", f"open{turn}", f"tiles{turn}")
        top = scratch.table(connected_components(more), "tops").select(F.col("node").alias("l"), F.col("label").alias("top"))
        alone = top.select(F.col("l").alias("node"), F.col("top").alias("label")).join(labels, "node", "left_anti")
        labels = labels.join(top, F.col("label") == F.col("l"), "left").select("node", F.coalesce("top", "label").alias("label"))
        return scratch.table(labels.unionByName(alone), "labels")


def _candidates(batch: pd.DataFrame, rows: int) -> np.ndarray:
    """Pairs (a matrix over the batch) of a cell's two tiles with near sketches and two labels, in their first shared band."""
    n = len(batch)
    tile, label = batch["tile"].to_numpy(), batch["label"].to_numpy()
    first, second, band = int(batch["first"].iat[0]), int(batch["second"].iat[0]), int(batch["key"].iat[0]) & 255
    a, b = np.flatnonzero(tile == first), np.flatnonzero(tile == second)
    out = np.zeros((n, n), bool)
    if len(a) and len(b):
        m = np.frombuffer(b"".join(batch["sketch"]), np.uint16).reshape(n, -1)
        for i in a.tolist():
            fit = b[(label[b] != label[i]) & ((b > i) | (first != second))]
            if len(fit):
                same = m[fit] == m[i]
                near = same.mean(1) >= AGREE
                if near.any() and band:
                    early = same[near][:, : band * rows].reshape(-1, band, rows).all(2).any(1)
                    near[np.flatnonzero(near)[early]] = False
                out[i, fit[near]] = True
    return out


def _forest(batch: pd.DataFrame, pairs: np.ndarray) -> list[tuple[int, int]]:
    """Links (as labels) that join different components of a cell: never more rows than the cell has nodes.

    Pairs that earlier links have joined already are not looked at; the others are confirmed on whole sets.
    """
    root = {x: x for x in batch["label"].tolist()}

    def find(x: int) -> int:
        while root[x] != x:
            root[x] = root[root[x]]
            x = root[x]
        return x

    label, sets, out = batch["label"].tolist(), batch["shingles"].tolist(), []
    for i, k in np.argwhere(pairs).tolist():
        a, b = find(label[i]), find(label[k])
        if a != b and _similar(sets[i], sets[k]):
            root[a] = b
            out.append((label[i], label[k]))
    return out


def near_duplicates(
    docs: DataFrame, width: int = WIDTH, permutations: int = PERMUTATIONS, rows: int = ROWS, star_rounds: int = STAR_ROUNDS
) -> DataFrame:
    """(doc_id, n_shingles, component_id, kept) of each row of ``docs`` (doc_id, text).

    Words are runs without ASCII white space, A-Z lower-cased; a set holds the distinct shingles of ``width`` words, or
    the whole sequence if it is shorter. Null, empty and blank texts have empty sets, are linked with nothing and keep
    component_id = doc_id. Rows with equal sets are one node; rows of one id with different sets are different nodes. A
    null doc_id takes the component of its copies, or null. Other columns are ignored; an empty table gives no rows.

    A bucket of k nodes never makes k*k pairs while it is one group of copies: each round links its members to one
    centre, a different one each time (first the most popular), and only buckets that still hold several components go
    on. What is left is compared in tiles on several tasks, each of which gives a spanning forest of its links, so no
    bucket is cut short and no group gives more links than nodes a tile. All tables but the result are deleted.
    """
    scratch = Scratch(docs.sparkSession)
    run = _Run(docs.select(F.col("doc_id").cast("bigint").alias("doc_id"), "text"), scratch, width, permutations, rows)
    out = _joined(run, run.components(star_rounds)).select(
        "doc_id", "n_shingles", F.coalesce("component_id", "doc_id").alias("component_id")
    )
    out = out.withColumn("kept", F.expr("doc_id <=> component_id"))
    return _only(scratch, out)


def _joined(run: _Run, labels: DataFrame) -> DataFrame:
    """The signed rows with their node's label and the smallest id of its component; both null without a node."""
    named = run.nodes.select("node", "digest", "low_id").join(labels, "node", "left").withColumn("label", F.coalesce("label", "node"))
    low = named.groupBy("label").agg(F.min("low_id").alias("component_id"))
    named = named.join(low, "label").select(F.col("digest").alias("d"), "label", "component_id")
    return run.signed.drop("sketch").join(named, F.col("digest") == F.col("d"), "left").drop("d")


def _only(scratch: Scratch, out: DataFrame) -> DataFrame:
    """Write the result, then delete all other tables."""
    result = Scratch(scratch.spark).table(out, "near_duplicates")
    scratch.drop()
    return result


def distinct_documents(docs: DataFrame) -> DataFrame:
    """The rows of ``docs`` without near copies: of each component the row of the smallest doc_id, null ids last.

    Rows, not ids, are taken out: another text of a taken id stays, and of rows alike in every column one stays. Rows
    with empty sets have no copies and all stay. An empty table gives no rows; further columns of any name stay.
    """
    a, b = (next(n for i in range(99) if (n := f"mark_{x}{i}") not in docs.columns) for x in "ab")
    held = [F.col(f"`{c}`") for c in docs.columns]
    shape = [c.isNull() for c in held]
    marked = docs.withColumn(a, F.xxhash64(*held, *shape)).withColumn(b, F.xxhash64(F.lit(1), *shape, *held))
    scratch = Scratch(docs.sparkSession)
    number = F.col("doc_id").cast("bigint")
    # A null id stands behind all others and still has a node.
    ids = F.coalesce(number, F.lit(2**63 - 1))
    run = _Run(marked.select(ids.alias("doc_id"), "text", a, b), scratch, WIDTH, PERMUTATIONS, ROWS)
    rows = _joined(run, run.components()).where("label is not null").select("label", F.struct("doc_id", a, b).alias("row"))
    rows = rows.groupBy("label", "row").agg(F.count("*").alias("n"))
    first = rows.groupBy("label").agg(F.min("row").alias("first"), F.sum("n").alias("n")).where("n > 1").select("label", "first")
    gone = rows.join(first, "label").withColumn("own", F.col("row") == F.col("first")).where("not own or n > 1")
    gone = _only(scratch, gone.select(F.col(f"row.{a}").alias(a), F.col(f"row.{b}").alias(b), "own"))
    kept = marked.join(gone, [a, b], "left_anti")
    once = marked.join(gone.where("own"), [a, b], "left_semi").dropDuplicates([a, b])
    return kept.unionByName(once).select(*docs.columns)
