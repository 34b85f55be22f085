"""Choosing, forcing and delegating plans; join chains; feedback of cardinalities; the response-time model."""

from __future__ import annotations

from dataclasses import dataclass, field
from itertools import combinations

from pyspark.sql import DataFrame, Window
from pyspark.sql import functions as F

from sitejoin.plans import model as M
from sitejoin.plans.notation import parse
from sitejoin.sources.literals import settled

SIDES = {"A": ("c_a", "d_a", 1), "B": ("c_b", "d_b", 2)}


def plan_cost(label: str, query_site: int = 1, j: str = "j") -> M.Cost:
    """Counts of one labelled plan of A and B, both with unclustered indexes, over a row of counts."""
    p = parse(label)
    c, _, site = SIDES[p.outer]
    d, _, other = SIDES[p.inner]
    at = {"outer": site, "inner": other}["inner" if p.outer_shipped else "outer"]
    cost = M.Cost()
    read = lambda x, index: M.index_scan(x) if index else M.seq_scan(x)
    cost += read(c, p.outer_index)
    if p.outer_shipped:
        cost += M.ship(c, M.W)
    if p.method == "M" and not p.outer_index:
        cost += M.sort(c, "projection", False)
    if p.transfer == "W":
        cost += read(d, p.inner_index) + M.ship(d, M.W) + M.store(d, "projection")
        cost += (M.sort(d, "projection", False) if not p.inner_index else M.Cost()) + M.merge(c, d, j, "projection") if p.method == "M" else M.nested_plain(c, d, j)
    elif p.transfer == "F":
        reply = f"greatest(1.0, ceil({j} / {c} * {M.W} / 4096.0))"
        msgs = f"{c} * (1.0 + {reply})"
        cost += M.Cost("0.0", f"2 * ({c} + {j}) * {M.P.buffer_copy}.0", msgs, f"{c} * 4.0 + {j} * {M.W} + {msgs} * 156.0")
        cost += M.nested_index(c, d, j) if p.inner_index else M.Cost(f"{c} * {M.pages(d)}", f"{c} * {d} * {M.P.compare}.0 + {j} * {M.P.match}.0")
    elif p.method == "M":
        cost += read(d, p.inner_index) + (M.sort(d, "projection", False) if not p.inner_index else M.Cost()) + M.merge(c, d, j, "projection")
    else:
        cost += M.nested_index(c, d, j) if p.inner_index else M.nested_plain(c, d, j)
    if at != query_site:
        cost += M.ship(j, M.RESULT)
    return M.Cost(*(f"cast({x} as double)" for x in (cost.io, cost.instr, cost.msgs, cost.bytes)))


def price_plans(counts: DataFrame, labels: list[str], query_site: int = 1, j: str = "j", keys: tuple[str, ...] = ("c_b",)) -> DataFrame:
    """A row for each label and row of ``counts``, which ``keys`` tell apart, in the order of plan numbers."""
    rows = []
    for n, label in enumerate(labels, 1):
        k = plan_cost(label, query_site, j)
        rows.append(f"select {', '.join(keys)}, {n} plan_no, '{label}' label, {k.io} io, {k.instr} instr, {k.msgs} msgs, {k.bytes} bytes from {{cells}}")
    return counts.sparkSession.sql(" union all ".join(rows), cells=settled(counts)).coalesce(8)


def price_plans_sql(counts: str, labels: list[str], query_site: int = 1, j: str = "j", keys: tuple[str, ...] = ("c_b",)) -> str:
    parts = []
    for n, label in enumerate(labels, 1):
        k = plan_cost(label, query_site, j)
        parts.append(f"select {', '.join(keys)}, {n}::int plan_no, '{label}' as label, {k.io} io, {k.instr} instr, {k.msgs} msgs, {k.bytes} bytes from cnt")
    return f"cnt as ({counts}), plans as ({' union all '.join(parts)})"


@dataclass
class Force:
    """A plan number for the next statement only."""

    plan_no: int | None = None

    def once(self, plan_no: int) -> None:
        self.plan_no = plan_no

    def choose(self, priced: DataFrame) -> DataFrame:
        """The forced plan, or the cheapest; the force is used up."""
        wanted, self.plan_no = self.plan_no, None
        if wanted is not None:
            return priced.where(F.col("plan_no") == wanted)
        return best(priced)


def best(priced: DataFrame) -> DataFrame:
    """The cheapest plan of each cell and profile; ties to the smaller number."""
    low = F.min_by(F.struct("plan_no", "label", "total_ms"), F.struct(F.round("total_ms", 6), "plan_no"))
    return priced.groupBy("c_b", "profile").agg(low.alias("b")).select("c_b", "profile", "b.*")


def weighted(priced: DataFrame, weights: DataFrame) -> DataFrame:
    """Plans under every profile: the same counts, other weights."""
    return priced.crossJoin(F.broadcast(weights)).withColumn("total_ms", F.expr(M.TOTAL)).withColumn("local_ms", F.expr(M.LOCAL)).withColumn("msg_ms", F.expr(M.MESSAGES))


def delegate(priced: DataFrame) -> DataFrame:
    """What each site decides again: of the plans with one order, site and transfer, the locally cheapest.

    The coordinator fixes order, join site and transfer; method and access paths within them are suggestions.
    """
    shape = F.regexp_replace(F.regexp_replace("label", "I", ""), "-[MN]-", "-")
    rows = priced.withColumn("global_shape", shape)
    low = F.min_by("label", F.struct(F.round("local_ms", 6), "plan_no"))
    chosen = rows.groupBy("c_b", "profile", "global_shape").agg(low.alias("worker_choice"), F.min_by("label", F.struct(F.round("total_ms", 6), "plan_no")).alias("coordinator_choice"))
    return chosen.withColumn("decided_by", F.when(F.col("worker_choice") == F.col("coordinator_choice"), "coordinator").otherwise("worker"))


@dataclass
class Chain:
    """Left-deep orders for n tables by dynamic programming over subsets and sites; only statistics reach the driver."""

    rows: dict[str, float]
    sites: dict[str, int]
    edges: dict[frozenset[str], float]  # filter factor of each join predicate
    width: float = 66
    weights: M.CostWeights = field(default_factory=lambda: M.PROFILES["lan_measured"])

    def move(self, n: float, width: float) -> float:
        msgs = max(1, -(-n * width // 4096))
        return self.weights.msg * msgs + self.weights.byte * (n * width + msgs * 156)

    def card(self, tables: frozenset[str]) -> float:
        out = 1.0
        for t in tables:
            out *= self.rows[t]
        for e, f in self.edges.items():
            if e <= tables:
                out *= f
        return out

    def plan(self, query_site: int = 1) -> tuple[float, tuple[str, ...], tuple[int, ...]]:
        """(ms, order, sites of the composites): the cheapest sequence of two-table joins without cross products."""
        sites = sorted(set(self.sites.values()) | {query_site})
        best: dict[tuple[frozenset[str], int], tuple[float, tuple[str, ...], tuple[int, ...]]] = {}
        for t in self.rows:
            for s in sites:
                best[frozenset([t]), s] = (0.0 if s == self.sites[t] else self.move(self.rows[t], self.width), (t,), ())
        for k in range(2, len(self.rows) + 1):
            for sub in map(frozenset, combinations(sorted(self.rows), k)):
                for t in sorted(sub):
                    rest = sub - {t}
                    if not any(t in e and len(e - {t} & rest) for e in self.edges):
                        continue
                    for s in sites:
                        for before in sites:
                            if (left := best.get((rest, before))) is None:
                                continue
                            ship = 0.0 if before == s else self.move(self.card(rest), self.width * (k - 1))
                            inner = best[frozenset([t]), s][0]
                            local = self.weights.cpu * (1000 * (self.card(rest) + self.rows[t]) + 3000 * self.card(sub))
                            new = (left[0] + ship + inner + local, (*left[1], t), (*left[2], s))
                            if (sub, s) not in best or new < best[sub, s]:
                                best[sub, s] = new
        every = frozenset(self.rows)
        ends = [(c + (0.0 if s == query_site else self.move(self.card(every), self.width * len(every))), o, w) for (sub, s), (c, o, w) in best.items() if sub == every]
        return min(ends)


def record_card(history: DataFrame, signature: str, card: DataFrame, ts: str) -> DataFrame:
    """The history with a newly seen join cardinality."""
    return history.unionByName(card.select(F.lit(signature).alias("signature"), F.col("card").cast("bigint").alias("card"), F.lit(ts).cast("timestamp").alias("ts")))


def feedback(history: DataFrame) -> DataFrame:
    """The latest cardinality seen for each join."""
    return history.groupBy("signature").agg(F.max_by("card", "ts").alias("card"))


def response_ms(kind: str, produce: str, message: str, join: str, blocks: str, store: str = "0.0", sort: str = "0.0", concurrent: bool = False) -> str:
    """SQL text of elapsed time: a shipped outer overlaps block by block, a shipped inner waits for its last block."""
    if kind == "ship_outer":
        return f"({produce} + {message} + {join} + ({blocks} - 1) * greatest({produce}, {message}, {join}))"
    if kind == "local":
        return f"({produce} * {blocks} + {sort} + {join} * {blocks})"
    sorts = f"({sort}) / 2" if concurrent else sort
    return f"({produce} + {message} + ({blocks} - 1) * greatest({produce}, {message}) + {store} + {sorts} + {join} * {blocks})"


def running_total(steps: DataFrame) -> DataFrame:
    """Bytes shipped up to and with each step of a run."""
    w = Window.partitionBy("run").orderBy("step_no").rowsBetween(Window.unboundedPreceding, 0)
    return steps.withColumn("bytes_so_far", F.sum("bytes").over(w))
