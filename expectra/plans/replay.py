"""DuckDB SQL that repeats walks, reports, bundles and indexes: all random numbers are hashes, so sampled results compare exactly."""

from __future__ import annotations

from dataclasses import dataclass
from statistics import NormalDist

from ..operators.walk import PARTS

Z = NormalDist().inv_cdf(0.985)


def number(text: str) -> str:
    return f"cast('0x' || substr(md5({text}), 1, 13) as bigint)"


@dataclass(frozen=True)
class Table:
    """One table of a walk: what follows ``from``, the text of its variable, the SQL of its probability, the column it is entered
    by with the one that gives it, and the condition checked."""

    source: str
    variable: str
    prob: str
    enter: str = ""
    via: str = ""
    check: str = ""


def indexed(t: Table, name: str) -> str:
    """(columns, variable, pos, d) of a table's index."""
    key = f"partition by {t.enter} " if t.enter else ""
    part = f"{number(f'cast({name}_v as varchar)')} % {PARTS}"
    return f"select *, row_number() over ({key}order by {part}, {name}_v) as {name}_pos, count(*) over ({key}) as {name}_d from (select *, {t.variable} as {name}_v, {t.prob} as {name}_p from {t.source})"


def walk(tables: list[Table], n: int, seed: int) -> str:
    """CTEs up to ``walked``: (walk_id, all columns, x), x being monomial times inverse probability."""
    parts, before = [], f"select range as walk_id, 1.0::double as inv from range({n})"
    for i, t in enumerate(tables):
        x = f"t{i}"
        parts.append(f"{x} as ({indexed(t, x)})")
        draw = lambda d: f"1 + {number(f'{chr(39)}{seed}:{chr(39)} || walk_id || {chr(39)}:{i}{chr(39)}')} % {d}"  # noqa: E731,B023
        if t.enter:
            fan = f"(select {t.enter} as {x}_k, count(*) as {x}_n from {x} group by 1)"
            hit = f"from ({before}) w join {fan} f on w.{t.via} = f.{x}_k join {x} on {x}.{t.enter} = f.{x}_k and {x}.{x}_pos = {draw(f'f.{x}_n')}"
        else:
            hit = f"from ({before}) w join (select count(*) as {x}_n from {x}) f on true join {x} on {x}.{x}_pos = {draw(f'f.{x}_n')}"
        parts.append(f"w{i} as (select w.* exclude (inv), {x}.*, w.inv * f.{x}_n as inv {hit}{f' where {t.check}' if t.check else ''})")
        before = f"select * from w{i}"
    mono = " * ".join(f"t{i}_p" for i in range(len(tables)))
    parts.append(f"walked as (select *, {mono} * inv as x from w{len(tables) - 1})")
    return "with " + ", ".join(parts)


def interval(sx: str, sxx: str, n: str, digits: int, extra: str = "") -> str:
    mean, se = f"{sx} / {n}", f"sqrt(greatest({sxx} / {n} - ({sx} / {n}) * ({sx} / {n}), 0.0::double) / greatest({n} - 1, 1))"
    return f"round({mean}, {digits}) as em_hat, round({se}, {digits}) as se, round({mean} - {Z!r} * {se}, {digits}) + 0.0::double as lo, round({mean} + {Z!r} * {se}, {digits}) as hi{extra}"


def estimate(tables: list[Table], n: int, seed: int, by: dict[str, str], digits: int = 4) -> str:
    """``by`` maps answer columns to their SQL."""
    names = "".join(f"{sql} as {c}, " for c, sql in by.items())
    tail = f" group by {', '.join(by.values())}" if by else ""
    return f"{walk(tables, n, seed)} select {names}{interval('coalesce(sum(x), 0)', 'coalesce(sum(x * x), 0)', f'{n}', digits)}, {n}::bigint as s, count(*) as hits from walked{tail}"


def reports(tables: list[Table], n: int, seed: int, by: list[str], batch: int, digits: int = 4) -> str:
    keys = "".join(f"{c}, " for c in by)
    same = "".join(f" and a.{c} is not distinct from g.{c}" for c in by)
    grid = f"select {keys}range as batch from (select distinct {', '.join(by)} from walked) cross join range({n // batch})" if by else f"select range as batch from range({n // batch})"
    state = f"(select walk_id // {batch} as batch, {keys}sum(x) as sx, sum(x * x) as sxx, count(*) as hits from walked group by {', '.join(str(i + 1) for i in range(1 + len(by)))})"
    over = f"over (partition by {', '.join('g.' + c for c in by) or '0'} order by g.batch)"
    total = ", ".join(f"sum(coalesce(a.{c}, 0)) {over} as {c}" for c in ("sx", "sxx", "hits"))
    run = f"select g.*, {total} from ({grid}) g left join {state} a on a.batch = g.batch{same}"
    cols = interval("sx", "sxx", f"((batch + 1) * {batch})", digits).split(", round(")
    known = [cols[0]] + [f"case when hits > 0 then round({c.rsplit(' as ', 1)[0]} end as {c.rsplit(' as ', 1)[1]}" for c in cols[1:]]
    return f"{walk(tables, n, seed)} select batch as report, {keys}((batch + 1) * {batch})::bigint as s, hits::bigint as hits, {', '.join(known)} from ({run})"


def bundles(source: str, where: str, tables: dict[str, tuple[str, str]], worlds: int, seed: int, by: dict[str, str]) -> str:
    """One row per world; ``tables`` maps a relation to the SQL of its variable and probability."""
    bits = " and ".join(f"cast('0x' || substr(md5('{seed}:{r}:' || {v} || ':' || (w // 8)), 4 * (w % 8) + 1, 4) as bigint) < {p} * 65536" for r, (v, p) in tables.items())
    names = "".join(f"{sql} as {c}, " for c, sql in by.items())
    tail = f" group by {', '.join(by.values())}" if by else ""
    return f"select {names}count(*) / {worlds}::double as em_hat from {source}, (select range::bigint as w from range({worlds})) where {where} and {bits}{tail}"
