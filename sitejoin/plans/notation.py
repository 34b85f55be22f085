"""Plan labels such as AIW-M-B: outer, method, inner; I for its index, W shipped whole, F fetched matches."""

from __future__ import annotations

import re
from dataclasses import dataclass

from pyspark.sql import Column, DataFrame, SparkSession
from pyspark.sql import functions as F

from sitejoin.sources.literals import literal_rows

LABEL = r"^([A-HJ-VX-Z]+?)(I?)(W?)-(M|N)-([A-HJ-VX-Z]+?)(I?)([WF]?)$"


@dataclass(frozen=True)
class AccessPlan:
    outer: str
    inner: str
    method: str
    outer_index: bool = False
    outer_shipped: bool = False
    inner_index: bool = False
    transfer: str = ""

    def __str__(self) -> str:
        return f"{self.outer}{'I' * self.outer_index}{'W' * self.outer_shipped}-{self.method}-{self.inner}{'I' * self.inner_index}{self.transfer}"

    @property
    def join_site(self) -> str:
        """The operand that stays; 'third' if both move."""
        if self.outer_shipped:
            return "third" if self.transfer else self.inner
        return self.outer

    @property
    def implied(self) -> set[str]:
        """Work that the label implies: sorts for a merge without index order, a temporary table for a whole inner."""
        work = set()
        if self.method == "M":
            work |= {f"sort {self.outer}"} if not self.outer_index else set()
            work |= {f"sort {self.inner}"} if not self.inner_index else set()
        if self.transfer == "W":
            work |= {f"store {self.inner}", f"lose index of {self.inner}"}
        return work


def parse(label: str) -> AccessPlan:
    m = re.fullmatch(LABEL, label)
    if not m:
        raise ValueError(f"not a plan label: {label}")
    return AccessPlan(m[1], m[5], m[4], bool(m[2]), bool(m[3]), bool(m[6]), m[7])


def parse_column(label: Column) -> list[Column]:
    """The label's parts as columns."""
    get = lambda k: F.regexp_extract(label, LABEL, k)
    return [
        get(1).alias("outer_table"), get(5).alias("inner_table"), get(4).alias("method"), (get(2) == "I").alias("outer_index"),
        (get(3) == "W").alias("outer_shipped"), (get(6) == "I").alias("inner_index"), get(7).alias("transfer"),
    ]


def enumerate_two_table(spark: SparkSession, third_site: bool = False) -> DataFrame:
    """All legal plans of A (site 1) and B (site 2), both indexed, numbered in a stable order: 48, or 80 with a third site.

    Option tables of a few rows are crossed and illegal rows dropped: fetching is for inners only; an outer always
    moves whole.
    """
    rows = lambda values, schema: F.broadcast(literal_rows(spark, values, schema))
    order = rows([("A", "B"), ("B", "A")], "outer_table string, inner_table string")
    place = [("outer", False, "W"), ("outer", False, "F"), ("inner", True, "")]
    place += [("third", True, "W"), ("third", True, "F")] if third_site else []
    where = rows(place, "join_at string, outer_shipped boolean, transfer string")
    method = rows([("M",), ("N",)], "method string")
    access = rows([(a, b) for a in (False, True) for b in (False, True)], "outer_index boolean, inner_index boolean")
    p = order.crossJoin(where).crossJoin(method).crossJoin(access)
    mark = lambda c, s: F.when(F.col(c), F.lit(s)).otherwise(F.lit(""))
    label = F.concat("outer_table", mark("outer_index", "I"), mark("outer_shipped", "W"), F.lit("-"), "method", F.lit("-"), "inner_table", mark("inner_index", "I"), "transfer")
    from pyspark.sql import Window

    number = F.row_number().over(Window.orderBy("outer_table", "join_at", "transfer", "method", "outer_index", "inner_index"))
    return p.select(number.alias("plan_no"), label.alias("label"), "*")


ENUMERATE_SQL = """select row_number() over (order by o, spot, transfer, m, oi, ii)::int plan_no,
  o || case when oi then 'I' else '' end || case when ow then 'W' else '' end || '-' || m || '-' || i || case when ii then 'I' else '' end || transfer as label,
  o outer_table, i inner_table, spot join_at, ow outer_shipped, transfer, m "method", oi outer_index, ii inner_index
from (values ('A', 'B'), ('B', 'A')) t(o, i), (values ('outer', false, 'W'), ('outer', false, 'F'), ('inner', true, '')) p(spot, ow, transfer),
  (values ('M'), ('N')) k(m), (values (false), (true)) x(oi), (values (false), (true)) y(ii)"""
