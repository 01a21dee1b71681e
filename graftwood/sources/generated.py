"""Graph families of the experiments, on ids of the given tables. Deterministic: weights and choices come from integer mixing.

A family is SQL over {ids} (a table of id, 0 to n - 1) that Spark and DuckDB read alike and that gives u, v and, for structured families, w;
elsewhere w is mixed from the ends.
"""

from __future__ import annotations

from collections.abc import Callable
from dataclasses import dataclass
from math import isqrt

from pyspark.sql import Column, DataFrame, SparkSession
from pyspark.sql import functions as F

from ..functions.scalars import mix, mix_sql, weight
from ..schema import Graph, as_graph
from ..session import materialize

ID_TABLE = {"orders": "o_orderkey", "customer": "c_custkey", "part": "p_partkey", "nation": "n_nationkey"}


def over(a: str, b: str | int) -> str:
    """Integer quotient of numbers that aren't negative, in either engine."""
    return f"cast(floor(({a}) / ({b})) as bigint)"


#: A number, or SQL that gives one: the size of a family that follows its table.
Size = int | str


@dataclass(frozen=True)
class Family:
    n: Size
    pairs: str
    own_weight: bool = False
    #: Percent of pairs that stay.
    keep: int = 100
    #: Only so many stay, the first in mixed order.
    first: Size | None = None
    table: str = "orders"
    #: Draws of ends, in place of pairs.
    draws: Size | None = None


def mesh2d(side: Size, keep: int = 100, table: str = "orders") -> Family:
    s = f"({side})"
    return Family(times(side, 2), f"select id as u, id + 1 as v from {{ids}} where id % {s} < {s} - 1 union all select id as u, id + {s} as v from {{ids}} where id < {s} * {s} - {s}", keep=keep, table=table)


def times(side: Size, power: int) -> Size:
    return side**power if isinstance(side, int) else " * ".join([f"({side})"] * power)


def mesh60(side: Size, table: str = "orders") -> Family:
    return mesh2d(side, 60, table)


def cube40(side: Size, keep: int = 40, table: str = "orders") -> Family:
    s, flat = f"({side})", times(side, 2)
    return Family(times(side, 3), f"select id as u, id + 1 as v from {{ids}} where id % {s} < {s} - 1 union all select id as u, id + {s} as v from {{ids}} where {over(f'id % ({flat})', s)} < {s} - 1 union all select id as u, id + {flat} as v from {{ids}} where id < {s} * {flat} - {flat}", keep=keep, table=table)


def random_m(n: Size, m: Size, table: str = "orders") -> Family:
    """About 1.2 m draws of ends, of which the first m distinct pairs in mixed order stay."""
    draws = -(-12 * m // 10) + 50 if isinstance(m, int) else f"-((-12 * ({m})) // 10) + 50"
    return Family(n, "", first=m, table=table, draws=draws)


def str0(n: Size, table: str = "orders") -> Family:
    """Leaders pair up at every level: id hangs on id less its lowest bit."""
    bit = "(id & (-id))"
    level = f"bit_count({bit} - 1)"
    return Family(n, f"select id - {bit} as u, id as v, cast({level} as bigint) * 1000000000 + {over(f'id - {bit}', f'2 * {bit}')} + 1 as w from {{ids}} where id > 0", True, table=table)


def levels_of(n: Size) -> str:
    """Rows (level, t, s): leaders stand t apart and form groups of s, the root of their number, until one is left."""
    if isinstance(n, str):
        return f"""(with recursive lv(level, t, s, lft) as (
            select 0, 1::bigint, greatest(2, floor(sqrt({n})))::bigint, ({n})::bigint
            union all select level + 1, t * s, greatest(2, floor(sqrt(ceil(lft / s))))::bigint, ceil(lft / s)::bigint from lv where ceil(lft / s) > 1) select level, t, s from lv)"""
    rows, left, stride = [], n, 1
    while left > 1 or not rows:
        group = max(2, isqrt(left))
        rows.append(f"({len(rows)}, {stride}, {group})")
        left, stride = -(-left // group), stride * group
    return f"(select col1 as level, cast(col2 as bigint) as t, cast(col3 as bigint) as s from values {', '.join(rows)})"


def grouped(n: Size, parent: str, table: str) -> Family:
    j, base = f"({over('id', 't')} % s)", f"({over('id', 't * s')} * t * s)"
    return Family(n, f"select {base} + {parent.format(j=j)} * t as u, id as v, cast(level as bigint) * 1000000000 + {over('id', 't')} + 1 as w from {{ids}} join {levels_of(n)} lv on id % t = 0 and {j} > 0", True, table=table)


def str1(n: Size, table: str = "orders") -> Family:
    """Chains of the root of n leaders."""
    return grouped(n, "({j} - 1)", table)


def str3(n: Size, table: str = "orders") -> Family:
    """Heap-shaped trees of the root of n leaders."""
    return grouped(n, "cast(floor(({j} - 1) / 2) as bigint)", table)


def halves_of(n: Size) -> str:
    """Rows (level, lft, chain, a, b): of lft leaders the first `chain` form one chain, the rest pairs; leader i > 0 of a level is vertex a * i + b."""
    if isinstance(n, str):
        chain = "case when lft <= 3 then lft else lft - 2 * (lft // 4) end"
        return f"""(with recursive lv(level, lft, a, b) as (
            select 0, ({n})::bigint, 1::bigint, 0::bigint
            union all select level + 1, 1 + (lft - ({chain})) // 2, 2 * a, a * (({chain}) - 2) + b from lv where 1 + (lft - ({chain})) // 2 > 1) select level, lft, {chain} as chain, a, b from lv)"""
    rows, left, a, b = [], n, 1, 0
    while left > 1 or not rows:
        chain = left if left <= 3 else left - 2 * (left // 4)
        rows.append(f"({len(rows)}, {left}, {chain}, {a}, {b})")
        left, a, b = 1 + (left - chain) // 2, 2 * a, a * (chain - 2) + b
    return f"(select col1 as level, {', '.join(f'cast(col{i} as bigint) as {c}' for i, c in enumerate(('lft', 'chain', 'a', 'b'), 2))} from values {', '.join(rows)})"


def str2(n: Size, table: str = "orders") -> Family:
    """Half of the leaders in one chain, the others in pairs."""
    named = "case when {i} = 0 then 0 else a * ({i}) + b end"
    return Family(n, f"select {named.format(i='id - 1')} as u, {named.format(i='id')} as v, cast(level as bigint) * 1000000000 + id as w from {{ids}} join {halves_of(n)} lv on id > 0 and id < lft and (id < chain or (id - chain) % 2 = 1)", True, table=table)


def stall_cycles(n: Size, p: int, table: str = "customer") -> Family:
    """Disjoint cycles of p vertices, which perfectly even workers could each block."""
    whole = n - n % p if isinstance(n, int) else f"({n}) - ({n}) % {p}"
    return Family(whole, f"select id as u, case when id % {p} = {p - 1} then id - {p - 1} else id + 1 end as v from {{ids}}", table=table)


def six_vertices() -> Family:
    """Two triangles and bridges: one round groups 0-2 and 3-5."""
    edges = [(0, 1, 1), (1, 2, 2), (0, 2, 6), (3, 4, 3), (4, 5, 4), (3, 5, 7), (2, 3, 9), (1, 4, 10)]
    rows = " union all ".join(f"select cast({u} as bigint) as u, cast({v} as bigint) as v, cast({w} as bigint) as w" for u, v, w in edges)
    return Family(6, rows, True, table="nation")


def dense(n: int, m: int, table: str = "customer") -> Family:
    """All pairs of n ids, thinned to m."""
    return Family(n, "select a.id as u, b.id as v from {ids} a join {ids} b on a.id < b.id", first=m, table=table)


def id_frame(spark: SparkSession, sf_dir: str, f: Family) -> DataFrame:
    """The first n ids of the family's table."""
    rows = spark.read.parquet(f"{sf_dir}/{f.table}.parquet")
    return rows.select(F.col(ID_TABLE[f.table]).cast("long").alias("id")).filter(F.col("id") < f.n)


def id_sql(f: Family) -> str:
    key = ID_TABLE[f.table]
    return f"(select {key}::bigint as id from {f.table} where {key} < {f.n})"


def edges_of(spark: SparkSession, ids: DataFrame, f: Family) -> DataFrame:
    """u, v, w with u < v. The family's sizes are numbers."""
    if f.draws is not None:
        i = F.col("id")
        drawn = spark.range(f.draws).select((mix(i, i + 1, 1) % f.n).alias("a"), (mix(i, i + 1, 2) % f.n).alias("b"))
        rows = drawn.select(F.least("a", "b").alias("u"), F.greatest("a", "b").alias("v")).filter("u <> v").distinct()
        if ids.filter("id >= 0").distinct().count() < f.n:  # else every number below n is an id
            rows = rows.join(ids.select(F.col("id").alias("u")), "u", "left_semi").join(ids.select(F.col("id").alias("v")), "v", "left_semi")
    else:
        rows = spark.sql(f.pairs, ids=ids)
        if "{ids}" not in f.pairs:  # listed edges: those between ids of the table
            rows = rows.join(ids.select(F.col("id").alias("u")), "u", "left_semi").join(ids.select(F.col("id").alias("v")), "v", "left_semi")
    order = [F.least("u", "v").alias("u"), F.greatest("u", "v").alias("v")]
    rows = rows.select(*order, "w") if f.own_weight else rows.select(*order)
    if f.keep < 100:
        rows = rows.filter(mix(F.col("u"), F.col("v"), 7) % 100 < f.keep)
    if f.first is not None:
        rows = first_in_order(rows.select("u", "v"), mix(F.col("u"), F.col("v"), 5), f.first)
    return rows if f.own_weight else rows.select("u", "v", weight(F.col("u"), F.col("v")).alias("w"))


#: Up to so many rows a limit's heap is small.
HEAP_ROWS = 1_000_000
#: Turns lie below 2 ** 31; a bin of the cut is this wide.
TURN_BIN = 1 << 19


def first_in_order(rows: DataFrame, turn: Column, first: int) -> DataFrame:
    """The first rows in order of turn, a mixed number below 2 ** 31, and then of their columns. Many are cut by bins of it: whole bins stay, and only the bin of the cut is sorted."""

    def least(part: DataFrame, n: int) -> DataFrame:
        return part.withColumn("turn", turn).orderBy("turn", *rows.columns).limit(n).drop("turn")

    if first <= HEAP_ROWS:
        return least(rows, first)
    drawn = materialize(rows, "drawn")
    number = F.floor(turn / TURN_BIN)
    below = 0
    for r in sorted(drawn.groupBy(number.alias("bin")).count().collect()):  # at most 4,096
        if below + r["count"] > first:
            return drawn.filter(number < r["bin"]).unionByName(least(drawn.filter(number == r["bin"]), first - below))
        below += r["count"]
    return drawn


def edges_sql(f: Family) -> str:
    ids = id_sql(f)
    if f.draws is not None:
        a, b = mix_sql("range", "range + 1", 1), mix_sql("range", "range + 1", 2)
        pairs = f"select distinct least(a, b) as u, greatest(a, b) as v from (select {a} % ({f.n}) as a, {b} % ({f.n}) as b from (select unnest(range(({f.draws})::bigint)) as range)) where a <> b"
        pairs = f"select * from ({pairs}) where u in (select id from {ids}) and v in (select id from {ids})"
    else:
        pairs = f.pairs.format(ids=ids)
    rows = f"select least(u, v)::bigint as u, greatest(u, v)::bigint as v{', w::bigint as w' if f.own_weight else ''} from ({pairs})"
    if f.keep < 100:
        rows = f"select * from ({rows}) where {mix_sql('u', 'v', 7)} % 100 < {f.keep}"
    if f.first is not None:
        rows = f"select u, v from (select u, v, row_number() over (order by {mix_sql('u', 'v', 5)}, u, v) as turn from ({rows})) where turn <= {f.first}"
    return rows if f.own_weight else f"select u, v, {mix_sql('u', 'v', 42)}::bigint as w from ({rows})"


def build(spark: SparkSession, sf_dir: str, f: Family) -> Graph:
    ids = id_frame(spark, sf_dir, f)
    return as_graph(edges_of(spark, ids, f), vertices=ids)


@dataclass(frozen=True)
class Sized:
    """A family whose size follows the rows of its table. of: from their number; sql: the same of {c}."""

    make: Callable[..., Family]
    of: Callable[[int], int] = int
    sql: str = "{c}"
    table: str = "orders"

    def family(self, spark: SparkSession, sf_dir: str) -> Family:
        return self.make(self.of(spark.read.parquet(f"{sf_dir}/{self.table}.parquet").count()))

    def graph(self, spark: SparkSession, sf_dir: str) -> Graph:
        return build(spark, sf_dir, self.family(spark, sf_dir))

    def edges(self, spark: SparkSession, sf_dir: str) -> DataFrame:
        f = self.family(spark, sf_dir)
        return edges_of(spark, id_frame(spark, sf_dir, f), f)

    def edges_sql(self) -> str:
        return edges_sql(self.make("(select " + self.sql.format(c=f"(select count(*) from {self.table})") + ")"))


def scaled(n: Size, k: int) -> Size:
    return n * k if isinstance(n, int) else f"{n} * {k}"


ROOT = {"of": isqrt, "sql": "floor(sqrt({c}))::bigint"}
FAMILIES = {
    "mesh2d": Sized(mesh2d, **ROOT), "mesh60": Sized(mesh60, **ROOT), "cube40": Sized(cube40, lambda c: int(c ** (1 / 3) + 1e-9), "floor(cbrt({c}) + 1e-9)::bigint"),
    **{f"random{k}": Sized(lambda n, k=k: random_m(n, scaled(n, k))) for k in (4, 6, 10, 20)},
    "str0": Sized(str0), "str1": Sized(str1), "str2": Sized(str2), "str3": Sized(str3),
    "stall_cycles": Sized(lambda n: stall_cycles(n, 7), table="customer"),
    "six_vertices": Sized(lambda n: six_vertices(), table="nation"),
    # fixed by the experiments
    "dense_pairs": Sized(lambda n: dense(1000, 400_000), table="customer"), "shrink": Sized(lambda n: random_m(10_000, 30_024)),
}
