"""The cost model as SQL text over one row of counts: four resource counts for each step, weights, and their totals.

The local formulas are this engine's own (see README): the reference fixes pages of 50 tuples, 40 buffer pages, at most
200 instructions to hash a tuple and what a sort's I/O includes; all other constants are declared here.
"""

from __future__ import annotations

from collections.abc import Iterator
from contextlib import contextmanager
from dataclasses import dataclass, replace

from pyspark.sql import DataFrame, SparkSession
from pyspark.sql import functions as F

from sitejoin.sources.literals import literal_rows, settled


@dataclass(frozen=True)
class CostWeights:
    """Milliseconds (or money) for an instruction, a page I/O, a message and a byte."""

    cpu: float
    io: float
    msg: float
    byte: float
    objective: str = "time"


#: Measured and hand-estimated weights of the fast network, and the simulated slow one.
PROFILES = {
    "lan_measured": CostWeights(0.0004, 17.00, 16.5, 0.002),
    "lan_estimated": CostWeights(0.0004, 23.48, 11.54, 0.002),
    "wan_simulated": CostWeights(0.0004, 17.00, 50.0, 0.2),
}


def from_hardware(mips: float, seek_ms: float, latency_ms: float, transfer_ms: float, msg_instructions: float, bits_per_s: float) -> CostWeights:
    """Weights from data sheets: one over the instruction rate, the time of a page, of a message's code, of eight bits."""
    return CostWeights(1 / (mips * 1000), seek_ms + latency_ms + transfer_ms, msg_instructions / (mips * 1000), 8000 / bits_per_s)


def profiles(spark: SparkSession) -> DataFrame:
    rows = [(k, w.cpu, w.io, w.msg, w.byte) for k, w in PROFILES.items()]
    return literal_rows(spark, rows, "profile string, w_cpu double, w_io double, w_msg double, w_byte double")


PROFILES_SQL = "(values " + ", ".join(f"('{k}', {w.cpu}::double, {w.io}::double, {w.msg}::double, {w.byte}::double)" for k, w in PROFILES.items()) + ") p(profile, w_cpu, w_io, w_msg, w_byte)"
TOTAL = "w_cpu * instr + w_io * io + w_msg * msgs + w_byte * bytes"
LOCAL, MESSAGES = "w_cpu * instr + w_io * io", "w_msg * msgs + w_byte * bytes"


@dataclass(frozen=True)
class LocalCostParams:
    """Instructions by action, index keys to a leaf page, pages in a site's buffer, tuples to a page."""

    tuple_: int = 1000
    match: int = 3000
    probe: int = 3500
    compare: int = 200
    key: int = 300
    insert: int = 500
    buffer_copy: int = 200
    hash_: int = 200
    leaf_keys: int = 300
    pages: int = 40
    to_page: int = 50


P = LocalCostParams()


@contextmanager
def buffer_of(pages: int) -> Iterator[None]:
    """Cost texts made within have ``pages`` in each site's buffer."""
    global P
    before, P = P, replace(P, pages=pages)
    try:
        yield
    finally:
        P = before


@dataclass(frozen=True)
class Cost:
    """SQL text of the four counts; costs add up step by step."""

    io: str = "0.0"
    instr: str = "0.0"
    msgs: str = "0.0"
    bytes: str = "0.0"

    def __add__(self, o: "Cost") -> "Cost":
        plus = lambda a, b: b if a == "0.0" else a if b == "0.0" else f"{a} + {b}"
        return Cost(plus(self.io, o.io), plus(self.instr, o.instr), plus(self.msgs, o.msgs), plus(self.bytes, o.bytes))


def pages(c: str, share: str = "1.0") -> str:
    return f"ceil({c} * {share} / {P.to_page}.0)"


def leaves(c: str) -> str:
    return f"ceil({c} / {P.leaf_keys}.0)"


def lg(c: str) -> str:
    return f"(ln(greatest({c}, 2)) / ln(2.0))"


def seq_scan(c: str) -> Cost:
    return Cost(pages(c), f"{c} * {P.tuple_}.0")


def touched(c: str, n: str, resident: bool = False, frames: int | None = None) -> str:
    """Page reads of n random probes into a table with its index under LRU: distinct pages while all fit in ``frames``, then misses."""
    frames = frames or P.pages
    if resident:
        return f"(case when {pages(c)} + {leaves(c)} <= {frames} then 0.0 else {n} * (1.0 - {frames}.0 / ({pages(c)} + {leaves(c)})) end)"
    fits = f"{pages(c)} * (1.0 - pow(1.0 - 1.0 / greatest({pages(c)}, 2.0), {n})) + {leaves(c)}"
    return f"(case when {pages(c)} + {leaves(c)} <= {frames} then {fits} else {frames}.0 + {n} * (1.0 - {frames}.0 / ({pages(c)} + {leaves(c)})) end)"


def index_scan(c: str, clustered: bool = False, frames: int | None = None) -> Cost:
    return Cost(f"{leaves(c)} + {pages(c)}" if clustered else touched(c, c, frames=frames), f"{c} * {P.tuple_}.0")


def index_only(c: str) -> Cost:
    return Cost(leaves(c), f"{c} * {P.key}.0")


def sort(c: str, share: str = "1.0", read: bool = True) -> Cost:
    """Read (unless the input is still in the buffer), write the runs; two more passes' I/O when they exceed the buffer."""
    size = pages(c, share)
    first = pages(c) if read else "0.0"
    return Cost(f"{first} + {size} + (case when {size} > {P.pages} then 2 * {size} else 0.0 end)", f"{c} * {lg(c)} * {P.compare}.0")


def store(c: str, share: str = "1.0") -> Cost:
    return Cost(pages(c, share), f"{c} * {P.insert}.0")


def temp_index(c: str) -> Cost:
    return Cost(leaves(c), f"{c} * {lg(c)} * {P.compare}.0")


def merge(c1: str, c2: str, j: str, share: str = "1.0") -> Cost:
    both = f"({pages(c1, share)} + {pages(c2, share)})"
    return Cost(f"(case when {both} > {P.pages} then {both} else 0.0 end)", f"({c1} + {c2}) * {P.compare}.0 + {j} * {P.match}.0")


def nested_index(outer: str, inner: str, j: str, resident: bool = False, clustered: bool = False, frames: int | None = None) -> Cost:
    io = f"least({touched(inner, j, resident, frames)}, {leaves(inner)} + {pages(inner)})" if clustered else touched(inner, j, resident, frames)
    return Cost(io, f"{outer} * {P.probe}.0 + {j} * {P.match}.0")


def nested_plain(outer: str, inner: str, j: str) -> Cost:
    return Cost(f"(case when {pages(inner)} <= {P.pages} then {pages(inner)} else {outer} * {pages(inner)} end)", f"{outer} * {inner} * {P.compare}.0 + {j} * {P.match}.0")


def hash_bits(c: str) -> Cost:
    return Cost("0.0", f"{c} * {P.hash_}.0")


def ship(n: str, width: str, block: int = 4096, envelope: int = 156) -> Cost:
    msgs = f"greatest(1.0, ceil({n} * {width} / {block}.0))"
    return Cost("0.0", f"2 * {n} * {P.buffer_copy}.0", msgs, f"{n} * {width} + {msgs} * {envelope}.0")


def vector(bits: int = 16384) -> Cost:
    return Cost("0.0", "0.0", f"{max(1, -(-bits // 8 // 4096))}.0", f"{bits // 8 + 156}.0")


W, RESULT = "(66.0 * projection)", "(132.0 * projection)"


def candidates() -> list[tuple[str, str, str, Cost]]:
    """(family, plan, condition, cost) for joining A (site 1) and B (site 2); the result goes to ``query_site``.

    Columns: c_a, c_b, d_a, d_b, sc_a, sc_b, bc_a, bc_b, j, projection, query_site, index_kind.
    """
    out: list[tuple[str, str, str, Cost]] = []
    none, some = "index_kind = 'none'", "index_kind <> 'none'"
    for here, there, site in (("a", "b", 1), ("b", "a", 2)):
        c, d = f"c_{here}", f"c_{there}"
        home = Cost(f"(case when query_site = {site} then 0.0 else 1.0 end) * 0.0")
        r = ship("j", RESULT)
        away = f"(case when query_site = {site} then 0.0 else 1.0 end)"
        result = home + Cost("0.0", f"{away} * ({r.instr})", f"{away} * ({r.msgs})", f"{away} * ({r.bytes})")
        name = here.upper(), there.upper()
        moved = ship(d, W)
        for clustered, when in ((False, "index_kind = 'unclustered'"), (True, "index_kind = 'clustered'")):
            out += [
                ("ref", f"{name[0]}I-M-{name[1]}IW", when, index_scan(d, clustered) + moved + store(d, "projection") + index_scan(c, clustered) + merge(c, d, "j", "projection") + result),
                ("ref", f"{name[1]}W-N-{name[0]}I", when, seq_scan(d) + moved + nested_index(d, c, "j", clustered=clustered) + result),
                ("semijoin", f"keys {name[0]} to {name[1]}, nested", when,
                 index_only(c) + ship(f"d_{here}", "4.0") + nested_index(f"d_{here}", d, f"sc_{there}", clustered=clustered) + ship(f"sc_{there}", W)
                 + nested_index(f"sc_{there}", c, "j", clustered=clustered) + result),
                ("filter", f"vector {name[0]} to {name[1]}, nested", when,
                 index_only(c) + hash_bits(c) + vector() + seq_scan(d) + hash_bits(d) + ship(f"bc_{there}", W) + nested_index(f"bc_{there}", c, "j", clustered=clustered) + result),
            ]
        out += [
            ("ref", f"{name[0]}-M-{name[1]}W", "1 = 1", sort(c, "projection") + seq_scan(d) + moved + store(d, "projection") + sort(d, "projection", False) + merge(c, d, "j", "projection") + result),
            ("ref", f"{name[0]}-N-{name[1]}W", "1 = 1", seq_scan(c) + seq_scan(d) + moved + store(d, "projection") + nested_plain(c, d, "j") + result),
            ("temp_index", f"{name[0]}-N-{name[1]}W indexed there", "1 = 1", seq_scan(c) + seq_scan(d) + moved + store(d, "projection") + temp_index(d) + nested_index(c, d, "j", True) + result),
            ("semijoin", f"keys {name[0]} to {name[1]}, merge", none,
             sort(c, "projection") + ship(f"d_{here}", "4.0") + sort(d, "projection") + merge(f"d_{here}", d, f"0 * sc_{there}", "projection") + ship(f"sc_{there}", W) + merge(c, f"sc_{there}", "j", "projection") + result),
            ("filter", f"vector {name[0]} to {name[1]}, merge", "1 = 1",
             seq_scan(c) + hash_bits(c) + vector() + seq_scan(d) + hash_bits(d) + ship(f"bc_{there}", W) + sort(f"bc_{there}", "projection", False)
             + sort(c, "projection") + merge(c, f"bc_{there}", "j", "projection") + result),
            ("filter_two_way", f"vectors {name[0]} to {name[1]} and back", "1 = 1",
             seq_scan(c) + hash_bits(c) + vector() + seq_scan(d) + hash_bits(d) + hash_bits(f"bc_{there}") + vector() + ship(f"bc_{there}", W)
             + sort(f"bc_{there}", "projection", False) + seq_scan(c) + hash_bits(c) + sort(f"bc_{here}", "projection", False) + merge(f"bc_{here}", f"bc_{there}", "j", "projection") + result),
        ]
    return [(f, p, w, Cost(*(f"cast({x} as double)" for x in (k.io, k.instr, k.msgs, k.bytes)))) for f, p, w, k in out]


def local_candidates() -> list[tuple[str, str, str, Cost]]:
    """The same join with both tables at one site, plain and by a local vector: no messages, and one buffer.

    Two index scans, or a scan and probes, compete for that buffer, so each table has half its pages.
    """
    half, out = max(1, P.pages // 2), []
    for c, d, x, y in (("c_a", "c_b", "a", "b"), ("c_b", "c_a", "b", "a")):
        one, two = x.upper(), y.upper()
        kept = f"bc_{y}"
        vector_of = hash_bits(c) + seq_scan(d) + hash_bits(d)
        for clustered, when in ((False, "index_kind = 'unclustered'"), (True, "index_kind = 'clustered'")):
            joined = merge(c, d, "j")
            out += [
                ("local", f"{one}I-M-{two}I", when, index_scan(c, clustered, half) + index_scan(d, clustered, half) + Cost("0.0", joined.instr)),
                ("local", f"{one}-N-{two}I", when, seq_scan(c) + nested_index(c, d, "j", clustered=clustered, frames=half)),
                ("local_filter", f"vector of {one}, {two} nested", when, index_only(c) + vector_of + nested_index(kept, c, "j", clustered=clustered, frames=half)),
            ]
        out += [
            ("local", f"{one}-M-{two}", "1 = 1", sort(c, "projection") + sort(d, "projection") + merge(c, d, "j", "projection")),
            ("local", f"{one}-N-{two}", "1 = 1", seq_scan(c) + nested_plain(c, d, "j")),
            ("local_filter", f"vector of {one}, {two} merged", "1 = 1",
             seq_scan(c) + vector_of + sort(kept, "projection", False) + sort(c, "projection") + merge(c, kept, "j", "projection")),
        ]
    return [(f, p, w, Cost(*(f"cast({x} as double)" for x in (k.io, k.instr, k.msgs, k.bytes)))) for f, p, w, k in out]


GRID_OPTIONS = (
    "(values (1), (2)) q(query_site), (values ('none'), ('unclustered'), ('clustered')) i(index_kind), (values (1.0), (0.5)) r(projection)"
)


def price(counts: DataFrame, weights: DataFrame, plans: list[tuple[str, str, str, Cost]] | None = None) -> DataFrame:
    """Every candidate plan of every grid cell under every profile: counts and weighted times. Counts are counted once."""
    spark = counts.sparkSession
    options = literal_rows(
        spark, [(q, i, p) for q in (1, 2) for i in ("none", "unclustered", "clustered") for p in (1.0, 0.5)], "query_site int, index_kind string, projection double"
    )
    cells = settled(counts.crossJoin(F.broadcast(options)))  # a dozen rows
    rows = spark.sql(
        " union all ".join(
            f"select c_b, query_site, index_kind, projection, '{f}' family, '{p}' plan, {k.io} io, {k.instr} instr, {k.msgs} msgs, {k.bytes} bytes from {{cells}} where {w}"
            for f, p, w, k in plans or candidates()
        ),
        cells=cells,
    )  # selects over inlined rows are folded when the plan is optimized: nothing is generated or compiled for them
    rows = rows.coalesce(8).crossJoin(F.broadcast(weights))
    return rows.withColumns({"total_ms": F.expr(TOTAL), "local_ms": F.expr(LOCAL), "msg_ms": F.expr(MESSAGES)})


def price_sql(grid: str, plans: list[tuple[str, str, str, Cost]] | None = None) -> str:
    """The same frame, one query for each plan."""
    parts = [
        f"select c_b, query_site, index_kind, projection, '{f}' family, '{p}' plan, {k.io} io, {k.instr} instr, {k.msgs} msgs, {k.bytes} bytes from cells where {w}"
        for f, p, w, k in plans or candidates()
    ]
    opts = GRID_OPTIONS.replace("(1.0), (0.5)", "(1.0::double), (0.5::double)")
    return f"cells as (select * from ({grid}) g, {opts}), raw as ({' union all '.join(parts)}), priced as (select *, {TOTAL} total_ms, {LOCAL} local_ms, {MESSAGES} msg_ms from raw, {PROFILES_SQL})"


def best_of_family(priced: DataFrame) -> DataFrame:
    """The cheapest plan of each family in each cell; with a temporary index the reference's own plans stay open."""
    cell = ["c_b", "profile", "query_site", "index_kind", "projection"]
    wider = priced.where("family = 'ref'").withColumn("family", F.lit("temp_index"))
    rows = priced.unionByName(wider)
    low = F.min_by(F.struct("plan", "total_ms", "local_ms", "msg_ms", "msgs", "bytes"), F.struct(F.round("total_ms", 6), "plan"))
    return rows.groupBy(*cell, "family").agg(low.alias("b")).select(*cell, "family", "b.*")


BEST_SQL = """wider as (select * from priced union all select * replace ('temp_index' as family) from priced where family = 'ref'),
numbered as (select *, row_number() over (partition by c_b, profile, query_site, index_kind, projection, family order by round(total_ms, 6), plan) nth from wider),
best as (select c_b, profile, query_site, index_kind, projection, family, plan, total_ms, local_ms, msg_ms, msgs, bytes from numbered where nth = 1)"""
