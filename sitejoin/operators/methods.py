"""Join strategies as lazy programs: each gives the join's rows and the ledger of what crossed between sites.

S sits at one site and T at another. Null keys match nothing and never cross as keys. All strategies of one join
return the same rows; they differ in their ledger and in the plan that Spark runs.
"""

from __future__ import annotations

from dataclasses import dataclass

from pyspark.sql import DataFrame, Window
from pyspark.sql import functions as F

from sitejoin.functions import bitvector
from sitejoin.functions.hashing import key_number
from sitejoin.operators import ledger as L
from sitejoin.sources.catalog import Relation, SiteContext, distinct_keys

#: Rows at most of a side whose nested loop without an index may run as a Cartesian product.
NESTED_ROWS = 10_000
HINTS = {"M": "merge", "N": "shuffle_hash", None: None}


@dataclass(frozen=True)
class JoinRun:
    """Rows and ledger, both lazy."""

    result: DataFrame
    ledger: DataFrame


def _join(s: Relation, t: Relation, method: str | None, t_df: DataFrame | None = None, s_df: DataFrame | None = None) -> DataFrame:
    left, right = s.df if s_df is None else s_df, t.df if t_df is None else t_df
    return left.join(right.hint(HINTS[method]) if HINTS[method] else right, list(s.on))


def _result(no: int, at: int, rows: DataFrame, s: Relation, t: Relation, ctx: SiteContext) -> list[DataFrame]:
    """The result's transfer, if the query is asked at another site."""
    return [] if at == ctx.query_site else [L.ship(no, "result", (at, ctx.query_site), rows, s.width + t.width, ctx)]


def _keys(r: Relation) -> DataFrame:
    keep = r.df
    for c in r.on:
        keep = keep.where(F.col(c).isNotNull())
    return keep.select(*r.on).distinct()


def remote_scan(df: DataFrame, site: int, width: int, ctx: SiteContext) -> JoinRun:
    """One table elsewhere: filtered and projected there, its rows come in blocks."""
    return JoinRun(df, L.ledger(L.ship(1, "rows", (site, ctx.query_site), df, width, ctx)))


def local_join(s: Relation, t: Relation, ctx: SiteContext, method: str | None = "M") -> JoinRun:
    """Both tables where the query is asked: nothing crosses."""
    return JoinRun(_join(s, t, method), L.ledger(spark=s.df.sparkSession))


def nested_local(s: Relation, t: Relation, ctx: SiteContext) -> JoinRun:
    """A nested loop without an index, only for sides of a checked size."""
    if max(s.df.count(), t.df.count()) > NESTED_ROWS:
        raise ValueError("a nested loop without an index is for small sides only")
    right = t.df.select(*[F.col(c).alias(f"_{c}") if c in t.on else F.col(c) for c in t.df.columns]).hint("shuffle_replicate_nl")
    rows = s.df.join(right, [F.col(c) == F.col(f"_{c}") for c in s.on]).drop(*[f"_{c}" for c in t.on])
    return JoinRun(rows, L.ledger(spark=s.df.sparkSession))


def ship_whole(s: Relation, t: Relation, ctx: SiteContext, method: str | None = "M") -> JoinRun:
    """The inner T crosses once in blocks and is joined at S's site."""
    rows = _join(s, t, method)
    return JoinRun(rows, L.ledger(L.ship(1, "inner", (t.site, s.site), t.df, t.width, ctx), *_result(2, s.site, rows, s, t, ctx)))


def ship_outer(s: Relation, t: Relation, ctx: SiteContext, method: str | None = "M") -> JoinRun:
    """The outer S crosses in blocks to T's site, where T's index can serve; the result goes where it is asked for."""
    rows = _join(s, t, method)
    return JoinRun(rows, L.ledger(L.ship(1, "outer", (s.site, t.site), s.df, s.width, ctx), *_result(2, t.site, rows, s, t, ctx)))


def join_at(site: int, s: Relation, t: Relation, ctx: SiteContext, method: str | None = "M") -> JoinRun:
    """Both inputs cross to a third site."""
    rows = _join(s, t, method)
    both = [L.ship(1, "outer", (s.site, site), s.df, s.width, ctx), L.ship(2, "inner", (t.site, site), t.df, t.width, ctx)]
    return JoinRun(rows, L.ledger(*both, *_result(3, site, rows, s, t, ctx)))


def fetch_matches(s: Relation, t: Relation, ctx: SiteContext, method: str | None = "M") -> JoinRun:
    """Each outer tuple asks for its matches: at least two messages a tuple, repeated keys ask again.

    Runs as one grouped count of the inner by key; nothing calls a site row by row.
    """
    on = list(s.on)
    per_key = t.df.groupBy(*on).agg(F.count("*").alias("_m"))
    asked = s.df.select(*on).join(per_key, on, "left").select(F.coalesce("_m", F.lit(0)).alias("m"))
    one = F.greatest(F.lit(1), F.ceil(F.col("m") * t.width / ctx.block))
    sums = asked.agg(F.count("*").alias("requests"), F.coalesce(F.sum("m"), F.lit(0)).alias("matches"), F.coalesce(F.sum(one), F.lit(0)).alias("replies"))
    ask = L._row(1, "requests", (s.site, t.site), sums.withColumn("tuples", F.col("requests")), F.col("requests") * ctx.key, F.col("requests"), ctx)
    give = L._row(2, "replies", (t.site, s.site), sums.withColumn("tuples", F.col("matches")), F.col("matches") * t.width, F.col("replies"), ctx)
    rows = _join(s, t, method)
    return JoinRun(rows, L.ledger(ask, give, *_result(3, s.site, rows, s, t, ctx)))


def fetch_matches_batched(s: Relation, t: Relation, ctx: SiteContext, order: str, dedupe: bool = True, method: str | None = "M") -> JoinRun:
    """Outer keys go in batches of one page; a batch's matches come back in blocks.

    ``order`` is a unique column of S that numbers its rows. The numbering is a global window, so this ledger is for
    outers of a few thousand rows, as the strategy is.
    """
    on, a_page = list(s.on), ctx.block // ctx.key
    nth = F.row_number().over(Window.orderBy(order)) - 1
    batch = s.df.select(*on, F.floor(nth / a_page).alias("batch"))
    keys = batch.select("batch", *on).distinct() if dedupe else batch
    per_key = t.df.groupBy(*on).agg(F.count("*").alias("_m"))
    sums = keys.join(per_key, on, "left").groupBy("batch").agg(F.count("*").alias("n"), F.sum(F.coalesce("_m", F.lit(0))).alias("m"))
    blocks = lambda n, w: F.greatest(F.lit(1), F.ceil(F.col(n) * w / ctx.block))
    both = sums.agg(
        F.coalesce(F.sum("n"), F.lit(0)).alias("n"), F.coalesce(F.sum("m"), F.lit(0)).alias("m"),
        F.coalesce(F.sum(blocks("n", ctx.key)), F.lit(0)).alias("asks"), F.coalesce(F.sum(blocks("m", t.width)), F.lit(0)).alias("gives"),
    )
    ask = L._row(1, "requests", (s.site, t.site), both.withColumn("tuples", F.col("n")), F.col("n") * ctx.key, F.col("asks"), ctx)
    give = L._row(2, "replies", (t.site, s.site), both.withColumn("tuples", F.col("m")), F.col("m") * t.width, F.col("gives"), ctx)
    rows = _join(s, t, method)
    return JoinRun(rows, L.ledger(ask, give, *_result(3, s.site, rows, s, t, ctx)))


def temp_index_join(s: Relation, t: Relation, ctx: SiteContext, direction: str = "t_to_s") -> JoinRun:
    """The shipped side is stored and indexed where it arrives: the build side of a hash join."""
    if direction == "t_to_s":
        rows = _join(s, t, "N")
        return JoinRun(rows, L.ledger(L.ship(1, "inner", (t.site, s.site), t.df, t.width, ctx), *_result(2, s.site, rows, s, t, ctx)))
    rows = t.df.join(s.df.hint("shuffle_hash"), list(s.on))
    return JoinRun(rows, L.ledger(L.ship(1, "inner", (s.site, t.site), s.df, s.width, ctx), *_result(2, t.site, rows, s, t, ctx)))


def semijoin_program(
    s: Relation, t: Relation, ctx: SiteContext, reduce: str = "t", indexed: bool = False, temp_index: bool = False, on_width: int | None = None
) -> JoinRun:
    """Distinct keys of one side cross; only the other side's partners come back, in key order.

    ``indexed`` reads the keys in index order (a sort within partitions that the merge reuses); ``temp_index`` hashes
    the survivors; ``reduce='s'`` mirrors the program and joins at T's site.
    """
    a, b = (s, t) if reduce == "t" else (t, s)
    keys = _keys(a)
    if indexed:
        keys = keys.sortWithinPartitions(*a.on)
    kept = b.df.join(keys.hint("merge"), list(a.on), "left_semi")
    rows = _join(a, b, "N" if temp_index else "M", kept)
    width = on_width or ctx.key
    steps = [L.ship(1, "keys", (a.site, b.site), keys, width, ctx), L.ship(2, "matches", (b.site, a.site), kept, b.width, ctx)]
    return JoinRun(rows, L.ledger(*steps, *_result(3, a.site, rows, s, t, ctx)))


def choose_first(s_distinct: int | None, t_distinct: int | None, s_rows: int, t_rows: int) -> str:
    """The side whose vector is built first: the one with fewer distinct keys, or the smaller where they are unknown."""
    a, b = (s_rows, t_rows) if s_distinct is None or t_distinct is None else (s_distinct, t_distinct)
    return "s" if a <= b else "t"


def _numbered(r: Relation) -> DataFrame:
    """The frame with one integer key for hashing: an integer column itself, any other key through its 64-bit hash."""
    plain = len(r.on) == 1 and dict(r.df.dtypes)[r.on[0]] in ("bigint", "int", "smallint", "tinyint")
    return r.df.withColumn("_key", F.col(r.on[0]).cast("bigint") if plain else key_number(*r.on))


def filter_join(
    s: Relation, t: Relation, ctx: SiteContext, bits: int | None = None, hashes: int = 1, two_way: str | None = None,
    form: str = "positions", indexed: bool = False, temp_index: bool = False, second_from: str = "survivors", local: bool = False,
) -> JoinRun:
    """Bit-vector filter join: S's vector goes to T, T's survivors come back and the join drops false positives.

    ``two_way='s_first'`` sends a vector of the survivors (or of all of T) back to shrink S before the join;
    ``'t_first'`` begins with T's vector, so that S's is built from survivors. ``form='bitmap'`` packs the vector.
    """
    bits = bits or ctx.bits
    a, b = _numbered(s), _numbered(t)
    steps, no = [], 1

    def test(df: DataFrame, source: DataFrame) -> tuple[DataFrame, DataFrame]:
        spots = bitvector.positions(source, "_key", bits, hashes)
        if form == "bitmap" and hashes == 1:
            return bitvector.probe_bitmaps(df, bitvector.bitmaps(source, "_key", bits), "_key", bits), spots
        return bitvector.probe(df, spots, "_key", bits, hashes), spots

    if two_way == "t_first":
        a, spots = test(a, b)
        steps.append(L.vector(no, (t.site, s.site), spots, bits, ctx))
        no += 1
    kept, spots = test(b, a)
    steps += [L.vector(no, (s.site, t.site), spots, bits, ctx), L.ship(no + 1, "survivors", (t.site, s.site), kept, t.width, ctx)]
    no += 2
    if two_way == "s_first":
        a, spots = test(a, kept if second_from == "survivors" else b)
        steps.append(L.vector(no, (t.site, s.site), spots, bits, ctx))
        no += 1
    kept, a = kept.drop("_key"), a.drop("_key")
    if indexed:
        kept = kept.sortWithinPartitions(*t.on)
    rows = _join(s, t, "N" if temp_index else "M", kept, a)
    if local:
        return JoinRun(rows, L.ledger(spark=s.df.sparkSession))
    return JoinRun(rows, L.ledger(*steps, *_result(no, s.site, rows, s, t, ctx)))


def planned_join(s: Relation, t: Relation, ctx: SiteContext, bits_a_key: int = 10) -> tuple[str, JoinRun]:
    """The form that statistics ask for, and its run: 'skip' joins T whole, the others filter T by S's vector first.

    The share of T's keys that S holds is taken as the ratio of distinct keys (the smaller set is contained in the
    larger). The vector has ``bits_a_key`` bits for each distinct key of S, at least the context's; where it is too large to
    broadcast it is a partitioned table.
    """
    few, many = distinct_keys(s), distinct_keys(t)
    bits = min(1 << 30, max(ctx.bits, 1 << (max(1, few * bits_a_key) - 1).bit_length()))
    form = bitvector.plan_form(bits, min(1.0, few / max(1, many)))
    return form, ship_whole(s, t, ctx, "M") if form == "skip" else filter_join(s, t, ctx, bits)


def hash_join(s: Relation, t: Relation, ctx: SiteContext) -> JoinRun:
    """Spark's shuffled hash join with T whole: a baseline beyond the implemented strategies."""
    rows = _join(s, t, "N")
    return JoinRun(rows, L.ledger(L.ship(1, "inner", (t.site, s.site), t.df, t.width, ctx), *_result(2, s.site, rows, s, t, ctx)))


def semijoin_rows(s: Relation, t: Relation) -> DataFrame:
    """T's rows with a partner in S."""
    return t.df.join(_keys(s), list(s.on), "left_semi")


def outer_reduced(s: Relation, t: Relation, ctx: SiteContext, bits: int | None = None) -> DataFrame:
    """S left outer join T with T reduced by S's vector: only the side that is not preserved may be reduced."""
    spots = bitvector.positions(_numbered(s), "_key", bits or ctx.bits)
    kept = bitvector.probe(_numbered(t), spots, "_key", bits or ctx.bits).drop("_key")
    return s.df.join(kept, list(s.on), "left_outer")
