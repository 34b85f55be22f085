"""Tables of a few literal rows."""

from __future__ import annotations

from collections.abc import Sequence

from pyspark.sql import DataFrame, SparkSession

#: Rows at most of a frame of counts that is counted once and then inlined.
SETTLED_ROWS = 4096


def _literal(v: object) -> str:
    if v is None:
        return "null"
    if isinstance(v, bool):
        return str(v).lower()
    return "'" + v.replace("'", "\\'") + "'" if isinstance(v, str) else repr(v)


def literal_rows(spark: SparkSession, rows: Sequence[tuple], schema: str) -> DataFrame:
    """Rows inlined into the plan: their size is known, so that crossing them needs no job and makes no partitions."""
    names = [c.strip().split(" ") for c in schema.split(",")]
    body = ", ".join("(" + ", ".join(map(_literal, r)) + ")" for r in rows)
    cast = ", ".join(f"cast(c{i} as {kind}) as {name}" for i, (name, kind) in enumerate(names))
    return spark.sql(f"select {cast} from values {body} as t({', '.join(f'c{i}' for i in range(len(names)))})")


def settled(df: DataFrame) -> DataFrame:
    """A frame of counts, one row for each cell of an experiment, counted once and inlined for the many plans that read it.

    Its size is that of the experiment and not of the data; beyond SETTLED_ROWS the frame stays as it is.
    """
    rows = df.limit(SETTLED_ROWS + 1).collect()
    if not 0 < len(rows) <= SETTLED_ROWS:
        return df
    return literal_rows(df.sparkSession, [tuple(r) for r in rows], ", ".join(f"{f.name} {f.dataType.simpleString()}" for f in df.schema))
