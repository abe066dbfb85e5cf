"""Point sets: ``pid`` and scaled coordinates x0, x1, ... taken from tables.

Coordinates are scaled to [0, 1] by minimum and maximum. Rows whose coordinates are null or
not finite are dropped, or raise an error with ``on_bad="error"``. A dimension that is
constant lies at 0.
"""

from __future__ import annotations

from dataclasses import dataclass

from pyspark.sql import Column, DataFrame, SparkSession
from pyspark.sql import functions as F


@dataclass(frozen=True)
class Recipe:
    """Where the points of a fixture come from; SQL text serves Spark and DuckDB alike."""

    table: str
    pid: str
    coords: tuple[str, ...]
    sql_coords: tuple[str, ...] | None = None

    @property
    def dims(self) -> int:
        return len(self.coords)


#: (l_orderkey, l_linenumber) isn't unique, so that lineitem's pid is a hash of the whole row.
_LINE = "l_orderkey l_partkey l_suppkey l_linenumber l_quantity l_extendedprice l_discount l_tax l_returnflag l_linestatus".split()
_LINE_PID = "CAST(conv(substring(md5(concat_ws('|', " + ", ".join(f"CAST({c} AS STRING)" for c in _LINE) + ")), 1, 13), 16, 10) AS BIGINT)"

RECIPES = {
    "lineitem2d": Recipe("lineitem", "line", ("l_quantity", "l_extendedprice")),
    "lineitem3d": Recipe("lineitem", "line", ("l_quantity", "l_extendedprice", "l_discount")),
    "lineitem5d": Recipe("lineitem", "line", ("l_quantity", "l_extendedprice", "l_discount", "l_tax", "CAST(l_partkey AS DOUBLE)")),
    "events2d": Recipe("events", "event_id", ("CAST(event_id AS DOUBLE)", "value")),
    "orders2d": Recipe("orders", "o_orderkey", ("CAST(o_custkey AS DOUBLE)", "o_totalprice")),
    "part2d": Recipe("part", "p_partkey", ("CAST(p_size AS DOUBLE)", "p_retailprice")),
    "customer2d": Recipe("customer", "c_custkey", ("c_acctbal", "CAST(c_nationkey AS DOUBLE)")),
    "supplier1d": Recipe("supplier", "s_suppkey", ("s_acctbal",)),
    "documents2d": Recipe("documents", "doc_id", ("ln(1 + n_chars)", "CAST(length(text) - length(replace(text, ' ', '')) AS DOUBLE)")),
    "pages2d": Recipe("pages", "page_id", ("CAST(length(html) AS DOUBLE)", "CAST(length(html) - length(replace(html, '<', '')) AS DOUBLE)")),
    "conversations2d": Recipe("conversations", "conv_id * 1000 + turn", ("CAST(turn AS DOUBLE)", "CAST(length(text) AS DOUBLE)")),
    "embed5d": Recipe("embeddings", "vec_id", tuple(f"CAST(embedding[{k}] AS DOUBLE)" for k in range(5)), tuple(f"CAST(embedding[{k + 1}] AS DOUBLE)" for k in range(5))),
    "embed10d": Recipe("embeddings", "vec_id", tuple(f"CAST(embedding[{k}] AS DOUBLE)" for k in range(10)), tuple(f"CAST(embedding[{k + 1}] AS DOUBLE)" for k in range(10))),
}


def coord_names(dims: int) -> list[str]:
    return [f"x{j}" for j in range(dims)]


def dims_of(points: DataFrame) -> list[str]:
    """The coordinate columns of a point set, in order."""
    return sorted((c for c in points.columns if c[0] == "x" and c[1:].isdigit()), key=lambda c: int(c[1:]))


def finite(points: DataFrame, on_bad: str = "drop") -> DataFrame:
    """Point set without rows that have a null or non-finite coordinate."""
    good = F.lit(True)
    for c in dims_of(points):
        good = good & F.col(c).isNotNull() & ~F.isnan(c) & (F.abs(c) != float("inf"))
    if on_bad == "drop":
        return points.where(good)
    return points.where(F.when(good, True).otherwise(F.raise_error(F.lit("a coordinate is null or not finite"))))


def scaled(points: DataFrame, keep: list[str] | None = None) -> DataFrame:
    """Coordinates moved and stretched to [0, 1]; the two ends are one aggregate row."""
    names = dims_of(points)
    ends = points.agg(*[f(c).alias(f"{tag}{c}") for c in names for f, tag in ((F.min, "_lo_"), (F.max, "_hi_"))])
    joined = points.crossJoin(F.broadcast(ends))  # one row
    cols = [F.coalesce(F.try_divide(F.col(c) - F.col(f"_lo_{c}"), F.col(f"_hi_{c}") - F.col(f"_lo_{c}")), F.lit(0.0)).alias(c) for c in names]
    return joined.select("pid", *(keep or []), *cols)


def load(spark: SparkSession, sf_dir: str, name: str) -> DataFrame:
    """The scaled point set of a recipe."""
    r = RECIPES[name]
    pid = _LINE_PID if r.pid == "line" else r.pid
    rows = spark.read.parquet(f"{sf_dir}/{r.table}.parquet")
    raw = rows.select(F.expr(f"CAST({pid} AS BIGINT)").alias("pid"), *[F.expr(f"CAST({c} AS DOUBLE)").alias(x) for c, x in zip(r.coords, coord_names(r.dims))])
    return scaled(finite(raw))


def load_sql(name: str) -> str:
    """DuckDB twin of ``load``: a SELECT of pid and coordinates."""
    r = RECIPES[name]
    if r.pid == "line":
        text = " || '|' || ".join(f"CAST({c} AS VARCHAR)" for c in _LINE)
        pid = f"CAST(('0x' || substr(md5({text}), 1, 13)) AS BIGINT)"
    else:
        pid = f"CAST({r.pid} AS BIGINT)"
    names = coord_names(r.dims)
    raw = ", ".join(f"CAST({c} AS DOUBLE) AS {x}" for c, x in zip(r.sql_coords or r.coords, names))
    cols = ", ".join(f"coalesce(({x} - min({x}) OVER ()) / nullif(max({x}) OVER () - min({x}) OVER (), 0), 0.0) AS {x}" for x in names)
    good = " AND ".join(f"{x} IS NOT NULL" for x in names)
    return f"SELECT pid, {cols} FROM (SELECT {pid} AS pid, {raw} FROM {r.table}) raw WHERE {good}"


def from_columns(df: DataFrame, pid: Column | str, *coords: Column | str, on_bad: str = "drop") -> DataFrame:
    """A scaled point set from any DataFrame; dates and times become epoch seconds, booleans 0 and 1."""

    def number(c: Column | str) -> Column:
        col = F.col(c) if isinstance(c, str) else c
        kind = df.select(col.alias("c")).schema["c"].dataType.typeName()
        if kind in ("timestamp", "timestamp_ntz", "date"):
            return F.unix_micros(col.cast("timestamp")).cast("double") / 1e6
        if kind == "daytimeinterval":
            return F.expr(f"extract(SECOND FROM {c})").cast("double")
        return col.cast("double")

    key = F.col(pid) if isinstance(pid, str) else pid
    return scaled(finite(df.select(key.cast("long").alias("pid"), *[number(c).alias(f"x{j}") for j, c in enumerate(coords)]), on_bad))
