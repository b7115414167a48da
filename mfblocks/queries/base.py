"""The registry, and the SQL pieces that the oracles share."""

from __future__ import annotations

from collections.abc import Callable

from pyspark.sql import Column, DataFrame, SparkSession
from pyspark.sql import functions as F

QUERIES: dict[str, Callable[[SparkSession, str], DataFrame]] = {}
ORACLE: dict[str, str] = {}
LAM = 0.05


def query(name: str, sql: str | None = None):
    def add(f: Callable[[SparkSession, str], DataFrame]):
        QUERIES[name] = f
        if sql:
            ORACLE[name] = sql
        return f

    return add


def rounded(df: DataFrame, digits: int, *columns: str) -> DataFrame:
    return df.withColumns({c: near(F.col(c), digits) for c in columns})


def near(c: Column, digits: int) -> Column:
    """Rounded, with one zero."""
    return F.round(c.cast("double"), digits) + F.lit(0.0)


BUY = """buy as (select o_custkey as "user", l_partkey as item, avg(l_quantity) as rating from lineitem join orders on l_orderkey = o_orderkey group by 1, 2)"""
SUPPLY = """supply as (select l_suppkey as "user", l_partkey as item, avg(l_quantity) as rating from lineitem group by 1, 2)"""
EVENT = """event as (select user_id as "user", cast(json_extract_string(props, '$.k') as bigint) as item, avg(value) as rating from events group by 1, 2)"""
TERM = """term as (select doc_id as "user", t as item, cast(count(*) as double) as rating from (select doc_id, unnest(string_split_regex(lower(text), '[^a-z0-9]+')) as t from documents) where t <> '' group by 1, 2)"""
EXAMPLE = """ex as (select * from (values (1, 1, 5.0e0), (1, 2, 3.0e0), (2, 1, 4.0e0), (2, 2, 1.0e0), (3, 2, 2.0e0)) as t("user", item, rating))"""


def h32(text: str) -> str:
    return f"cast('0x' || substr(md5({text}), 1, 8) as bigint)"


BUCKET = f"""({h32('''"user" || ':' || item''')} % 10)"""


def sql_start(name: str, ratings: str, side: str, rank: int, seed: int = 42) -> str:
    col = '"user"' if side == "user" else side
    fs = ", ".join(f"{h32(f'''\'{side[0]}:\' || id || \':{d}:{seed}\'''')} / 4294967296e0 * {1 / rank**0.5!r}e0 as f{d}" for d in range(rank))
    return f"{name} as (select id, {fs} from (select distinct {col} as id from {ratings}))"


def sql_gram(name: str, ratings: str, factors: str, side: str, rank: int) -> str:
    dst, src = ('"user"', "item") if side == "user" else ("item", '"user"')
    g = ", ".join(f"sum(f{a} * f{b}) as g{a}{b}" for a in range(rank) for b in range(a + 1))
    h = ", ".join(f"sum(rating * f{a}) as h{a}" for a in range(rank))
    return f"{name} as (select r.{dst} as id, count(*) as n, {g}, {h} from {ratings} r join {factors} f on f.id = r.{src} group by 1)"


def sql_solve(name: str, gram: str, rank: int, lam: float = LAM, reg: str = "plain") -> str:
    ridge = f"{lam}e0 * n" if reg == "count" else f"{lam}e0"
    if rank == 1:
        return f"{name} as (select id, h0 / (g00 + {ridge}) as f0 from {gram})"
    if rank == 2:
        return f"""{name} as (select id, ((g11 + {ridge}) * h0 - g10 * h1) / ((g00 + {ridge}) * (g11 + {ridge}) - g10 * g10) as f0,
            ((g00 + {ridge}) * h1 - g10 * h0) / ((g00 + {ridge}) * (g11 + {ridge}) - g10 * g10) as f1 from {gram})"""
    det = lambda m: " + ".join(f"{s} {m[0][i]} * {m[1][j]} * {m[2][k]}" for s, i, j, k in (("", 0, 1, 2), ("", 1, 2, 0), ("", 2, 0, 1), ("-1 *", 2, 1, 0), ("-1 *", 1, 0, 2), ("-1 *", 0, 2, 1)))
    m = [[f"a{max(i, j)}{min(i, j)}" for j in range(3)] for i in range(3)]
    cols = []
    for c in range(3):
        mc = [[f"h{i}" if j == c else m[i][j] for j in range(3)] for i in range(3)]
        cols.append(f"({det(mc)}) / ({det(m)}) as f{c}")
    diag = ", ".join(f"g{i}{i} + {ridge} as a{i}{i}" for i in range(3))
    return f"{name} as (select id, {', '.join(cols)} from (select *, {diag}, g10 as a10, g20 as a20, g21 as a21 from {gram}))"


def sql_als(ratings: str, rank: int, rounds: int, lam: float = LAM, reg: str = "plain", start: str | None = None) -> str:
    """CTEs v0, then u1, v1, u2, ...: factors after each half-step, users first."""
    out = [start or sql_start("v0", ratings, "item", rank)]
    for i in range(1, rounds + 1):
        out += [sql_gram(f"gu{i}", ratings, f"v{i - 1}", "user", rank), sql_solve(f"u{i}", f"gu{i}", rank, lam, reg)]
        out += [sql_gram(f"gv{i}", ratings, f"u{i}", "item", rank), sql_solve(f"v{i}", f"gv{i}", rank, lam, reg)]
    return ", ".join(out)


def sql_score(rank: int) -> str:
    return " + ".join(f"u.f{d} * v.f{d}" for d in range(rank))


def sql_objective(ratings: str, users: str, items: str, rank: int, lam: float = LAM) -> str:
    """A scalar subquery."""
    square = " + ".join(f"f{d} * f{d}" for d in range(rank))
    return f"""((select sum((rating - ({sql_score(rank)})) * (rating - ({sql_score(rank)}))) from {ratings} r join {users} u on u.id = r."user" join {items} v on v.id = r.item) + {lam}e0 * ((select sum({square}) from {users}) + (select sum({square}) from {items})))"""


def sql_rmse(ratings: str, users: str, items: str, rank: int, where: str = "true") -> str:
    return f"""(select sqrt(avg((rating - ({sql_score(rank)})) * (rating - ({sql_score(rank)})))) from {ratings} r join {users} u on u.id = r."user" join {items} v on v.id = r.item where {where})"""


def sql_factors(table: str, rank: int, digits: int = 5) -> str:
    return f"select id, {', '.join(f'round(f{d}, {digits}) + 0 as f{d}' for d in range(rank))} from {table}"
