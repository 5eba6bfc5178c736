"""Point sets: coordinates ``x0, x1[, x2]`` from any table, cleaned; the stand-ins for the paper's data.

A scan reads only the columns that the coordinates need. Rows with a null, NaN or infinite coordinate are
dropped; ``dropped`` counts them. Ids play no part in any result.
"""

from __future__ import annotations

from dataclasses import dataclass

from pyspark.sql import Column, DataFrame, SparkSession
from pyspark.sql import functions as F

PRIME = 2147483647
#: One chain of multipliers and shifts per axis, for centres and for offsets.
CENTRE = [(48271, 11, 40692, 7, 33554393), (39373, 101, 16807, 29, 25165813), (62089911, 5, 30269, 17, 19999999)]
OFFSET = [(69621, 3, 45742, 19, 31415927), (41358, 23, 51081, 13, 27182819), (50331653, 31, 37713, 2, 14142137)]
DOMAIN, CLUSTERS, EXTENT = 1_000_000, 50, 10_000


@dataclass
class PointSet:
    name: str
    df: DataFrame
    d: int

    @property
    def coords(self) -> list[str]:
        return [f"x{k}" for k in range(self.d)]


def clean(df: DataFrame, coords: list[Column | str]) -> DataFrame:
    """The coordinates as doubles x0, x1, ...; rows with a null or non-finite one are gone."""
    cols = [(F.col(c) if isinstance(c, str) else c).cast("double").alias(f"x{k}") for k, c in enumerate(coords)]
    out = df.select(*cols)
    inf = float("inf")
    for k in range(len(coords)):
        out = out.where(F.col(f"x{k}").isNotNull() & ~F.isnan(f"x{k}") & (F.abs(F.col(f"x{k}")) < inf))
    return out


def dropped(df: DataFrame, coords: list[Column | str]) -> DataFrame:
    """One row: n, kept, dropped."""
    cols = [(F.col(c) if isinstance(c, str) else c).cast("double") for c in coords]
    ok = F.lit(True)
    for c in cols:
        ok = ok & c.isNotNull() & ~F.isnan(c) & (F.abs(c) < float("inf"))
    good = F.coalesce(ok, F.lit(False)).cast("long")
    return df.agg(F.count("*").alias("n"), F.coalesce(F.sum(good), F.lit(0)).alias("kept"), F.coalesce(F.sum(1 - good), F.lit(0)).alias("dropped"))


def seconds(ts: str) -> Column:
    """Seconds since 1970 with fractions, whatever the session's time zone."""
    return F.expr(f"timestampdiff(MICROSECOND, timestamp_ntz'1970-01-01 00:00:00', {ts})") / F.lit(1e6)


def mixed(key: Column, chain: tuple) -> Column:
    a, s, b, t, c = chain
    x = (key % PRIME) * a % PRIME
    x = (x + s) * b % PRIME
    return (x + t) * c % PRIME


def clusters(df: DataFrame, group: Column, key: Column, d: int, n: int = CLUSTERS, extent: int = EXTENT, domain: int = DOMAIN) -> DataFrame:
    """Points in ``n`` boxes of side ``extent`` at pseudo-random places of ``[0, domain)^d``; integers only."""
    axes = [(mixed(group % n + 1, CENTRE[k]) % (domain - extent) + mixed(key + 1, OFFSET[k]) % extent).alias(f"c{k}") for k in range(d)]
    return clean(df.select(*axes), [f"c{k}" for k in range(d)])


def _mixed_sql(key: str, chain: tuple) -> str:
    a, s, b, t, c = chain
    return f"((((({key}) % {PRIME}) * {a} % {PRIME} + {s}) * {b} % {PRIME} + {t}) * {c} % {PRIME})"


def _clusters_sql(d: int) -> str:
    key = "l_orderkey * 8 + l_linenumber + 1"
    axes = [f"({_mixed_sql('l_partkey % 50 + 1', CENTRE[k])} % {DOMAIN - EXTENT} + {_mixed_sql(key, OFFSET[k])} % {EXTENT})::DOUBLE AS x{k}" for k in range(d)]
    return f"SELECT {', '.join(axes)} FROM lineitem"


SECONDS_SQL = "epoch_us({}) / 1e6"
#: name -> (table, coordinates in Spark's SQL, ":seconds" for a time column; the same in DuckDB's SQL)
SETS: dict[str, tuple[str, list, list]] = {
    "P3": ("events", ["ts:seconds", "value"], [SECONDS_SQL.format("ts"), "value"]),
    "P4": ("documents", ["n_chars", "size(split(text, ' '))"], ["n_chars", "len(string_split(text, ' '))"]),
    "P5": ("part", ["p_partkey", "p_retailprice"], ["p_partkey", "p_retailprice"]),
    "P6": ("embeddings", ["embedding[0]", "embedding[1]"], ["embedding[1]", "embedding[2]"]),
    "P7": ("embeddings", ["embedding[0]", "embedding[1]", "embedding[2]"], ["embedding[1]", "embedding[2]", "embedding[3]"]),
    "P8": ("events", ["ts:seconds", "user_id", "value"], [SECONDS_SQL.format("ts"), "user_id", "value"]),
    "C1": ("orders", ["o_orderdate:seconds", "o_totalprice"], [SECONDS_SQL.format("o_orderdate"), "o_totalprice"]),
    "C2": ("lineitem", ["l_quantity", "l_extendedprice"], ["l_quantity", "l_extendedprice"]),
    "C3": ("lineitem", ["l_shipdate:seconds", "l_extendedprice", "l_quantity"], [SECONDS_SQL.format("l_shipdate"), "l_extendedprice", "l_quantity"]),
    "C4": ("conversations", ["turn", "length(text)"], ["turn", "length(text)"]),
    "C5": ("pages", ["length(url)", "length(html)"], ["length(url)", "length(html)"]),
}
NAMES = ["P1", "P2", "P3", "P4", "P5", "P6", "P7", "P8", "C1", "C2", "C3", "C4", "C5", "C6"]


def point_set(spark: SparkSession, sf_dir: str, name: str) -> PointSet:
    read = lambda t: spark.read.parquet(f"{sf_dir}/{t}.parquet")
    if name in ("P1", "P2"):
        d = 2 if name == "P1" else 3
        key = F.col("l_orderkey") * 8 + F.col("l_linenumber")
        return PointSet(name, clusters(read("lineitem"), F.col("l_partkey"), key, d), d)
    if name == "C6":
        both = read("lineitem").join(read("part"), F.col("l_partkey") == F.col("p_partkey"))
        return PointSet(name, clean(both, ["p_retailprice", "l_extendedprice"]), 2)
    table, coords, _ = SETS[name]
    return PointSet(name, clean(read(table), [seconds(c.split(":")[0]) if ":" in c else F.expr(c) for c in coords]), len(coords))


def points_sql(name: str) -> str:
    """The same points in DuckDB's SQL."""
    if name in ("P1", "P2"):
        return _clusters_sql(2 if name == "P1" else 3)
    if name == "C6":
        return "SELECT p_retailprice::DOUBLE AS x0, l_extendedprice::DOUBLE AS x1 FROM lineitem JOIN part ON l_partkey = p_partkey"
    table, _, coords = SETS[name]
    keep = " AND ".join(f"({c}) IS NOT NULL" for c in coords)
    return f"SELECT {', '.join(f'({c})::DOUBLE AS x{k}' for k, c in enumerate(coords))} FROM {table} WHERE {keep}"


def dimension(name: str) -> int:
    return {"P1": 2, "P2": 3, "C6": 2}.get(name) or len(SETS[name][1])


def read_points(spark: SparkSession, path: str, fmt: str, coords: list[str], schema: str, **options) -> DataFrame:
    """Points from CSV, JSON, ORC, Parquet files: the schema is given, never inferred."""
    return clean(spark.read.format(fmt).schema(schema).options(**options).load(path), coords)
