"""DuckDB SQL that answers what the engine's queries answer: exact results and sampled estimates alike."""

from __future__ import annotations

from math import exp, factorial

VISITS = """(select event_id, ts, user_id as page, case when (event_id * 7919) % 1000 < 410 then 'L00' when (event_id * 7919) % 1000 < 449 then 'L01'
 else 'L0' || cast(((event_id * 7919) % 1000) % 8 + 2 as varchar) end as lang10, cast(round(value * 100) as bigint) as views from events)"""
SIZES = f"""(select page, lang10, (page * 7877 + 131 * cast(substr(lang10, 2, 2) as int)) % 10000 as pagesize from (select distinct page, lang10 from {VISITS}))"""
Z = 1.959963984540054


def blocks_cte(source: str, block: str, group: str, value: str, where: str = "true", seed: str = "42", order: str = "random") -> str:
    """src, part (block totals), rk (block ranks) and nb (number of blocks)."""
    by = f"md5('{seed}:' || cast(b as varchar)), b" if order == "random" else "b"
    return f"""src as (select cast(floor({block}) as bigint) as b, {group} as g, {value} as v, ({where}) as ok from {source}),
man as (select b, count(*) as n_rows from src group by b), nb as (select count(*) as big from man),
rk as (select b, n_rows, row_number() over (order by {by}) as r from man),
part as (select b, g, count(v) as rows, sum(v) as t, sum(v * v) as s2 from src where ok group by b, g having sum(v) is not null)"""


def steps_cte(every: int = 2) -> str:
    return f"steps as (select row_number() over (order by n) as step, n from (select distinct greatest(1, (big * s * {every} + 99) // 100) as n from nb, range(1, {-(-100 // every) + 1}) as q(s)))"


def half_width(n: str, big: str, s1: str, q: str, z: float | str = Z, fpc: bool = True, ddof: int = 1) -> str:
    shrink = f"(1 - cast({n} as double) / {big})" if fpc else "1"
    body = f"{z} * sqrt(cast({big} as double) * {big} * cast({n} * {q} - {s1} * {s1} as double) / {n} / ({n} - {ddof}) * {shrink} / {n})"
    return f"case when {n} >= {big} and {'true' if fpc else 'false'} then 0.0 when {n} < 2 then null else {body} end"


def curve_sql(source: str, block: str, group: str, value: str, name: str, where: str = "true", every: int = 2, seed: str = "42", order: str = "random", z: float | str = Z, fpc: bool = True, ddof: int = 1, digits: int = 4) -> str:
    """Estimate and half-width of a SUM at every step of the schedule."""
    return f"""with {blocks_cte(source, block, group, value, where, seed, order)}, {steps_cte(every)},
cur as (select st.step, st.n, nb.big, gg.g, coalesce(sum(p.t), 0) as s1, coalesce(sum(p.t * p.t), 0) as q
        from steps st cross join nb cross join (select distinct g from part) gg
        left join (select part.*, rk.r from part join rk using (b)) p on p.g is not distinct from gg.g and p.r <= st.n group by all)
select cast(step as int) as step, g as {name}, cast(n as bigint) as n_units, round(big * cast(s1 as double) / n, {digits}) as estimate,
       round({half_width('n', 'big', 's1', 'q', z, fpc, ddof)}, {digits}) as half_width from cur"""


def at_sql(source: str, block: str, group: str, value: str, name: str, n: int, where: str = "true", z: float | str = Z, fpc: bool = True, ddof: int = 1, seed: str = "42") -> str:
    """Estimate and half-width of a SUM after n blocks."""
    return f"""with {blocks_cte(source, block, group, value, where, seed)},
cur as (select g, big, sum(t) as s1, sum(t * t) as q from part join rk using (b) cross join nb where r <= {n} group by all)
select g as {name}, cast({n} as bigint) as n_units, round(big * cast(s1 as double) / {n}, 4) as estimate, round({half_width(str(n), 'big', 's1', 'q', z, fpc, ddof)}, 4) as half_width from cur"""


def smooth_sql(source: str, block: str, group: str, value: str, name: str, n: int, op: str) -> str:
    """AVG, VARIANCE or STDDEV after n blocks, with the delta method."""
    if op == "avg":
        est, var = "m1", "(q11 - 2 * m1 * q01 + m1 * m1 * q00)"
    else:
        a = "(2 * m1 * m1 - m2)"
        est, var = "(m2 - m1 * m1)", f"(q22 + 4 * m1 * m1 * q11 + {a} * {a} * q00 - 4 * m1 * q12 + 2 * {a} * q02 - 4 * m1 * {a} * q01)"
    var = f"{var} / ({n} - 1) / pow(s0 / {n}, 2) * (1 - {n}.0 / big) / {n}"
    if op == "stddev":
        est, var = f"sqrt({est})", f"({var}) / (4 * {est})"
    return f"""with {blocks_cte(source, block, group, value)},
d as (select g, big, cast(rows as double) as n0, cast(t as double) as t, cast(s2 as double) as s2 from part join rk using (b) cross join nb where r <= {n}),
m as (select g, big, sum(n0) as s0, sum(t) as s1, sum(s2) as ss, sum(n0 * n0) as q00, sum(n0 * t) as q01, sum(t * t) as q11, sum(n0 * s2) as q02, sum(t * s2) as q12, sum(s2 * s2) as q22 from d group by all),
f as (select *, s1 / s0 as m1, ss / s0 as m2 from m)
select g as {name}, cast({n} as bigint) as n_units, round({est}, 2) as estimate, round({Z} * sqrt({var}), 1) as half_width from f"""


_PAIRS = {
    "u*v": ("a.x1 * b.x1", "a.x2 * b.x1 * b.x1", "a.x1 * a.x1 * b.x2", "a.x2 * b.x2"),
    "u": ("a.x1 * b.c", "a.x2 * b.c * b.c", "a.x1 * a.x1 * b.c", "a.x2 * b.c"),
    "v": ("a.c * b.x1", "a.c * b.x1 * b.x1", "a.c * a.c * b.x2", "a.c * b.x2"),
    "1": ("a.c * b.c", "a.c * b.c * b.c", "a.c * a.c * b.c", "a.c * b.c"),
    "u+v": ("a.x1 * b.c + a.c * b.x1", "b.c * b.c * a.x2 + 2 * b.c * a.x1 * b.x1 + a.c * b.x1 * b.x1", "a.x1 * a.x1 * b.c + 2 * a.x1 * a.c * b.x1 + a.c * a.c * b.x2", "a.x2 * b.c + 2 * a.x1 * b.x1 + a.c * b.x2"),
}


def _draw_sql(name: str, m: int, f2: float, draw: str) -> str:
    """The rows of phase 2, with ``w``, from the rows ``<name>1`` of phase 1."""
    digest = f"md5('42p:{name}:' || rid)"
    cell = "h" if draw in ("stratum_srs", "equal", "neyman") else "b, h"
    ranked = f"select *, row_number() over (partition by {cell} order by {digest}, rid) as pos, count(*) over (partition by {cell}) as cell from {name}1"
    number = "cast('0x' || substr({}, 1, 8) as bigint)"
    if f2 >= 1:
        return f"{name}2 as (select *, 1 as w from {name}1)"
    if draw == "threshold":
        return f"{name}2 as (select *, 1 as w from {name}1 where {number.format(digest)} < {int(f2 * 2**32)})"
    if draw == "poisson":
        cdf = [sum(exp(-f2) * f2**i / factorial(i) for i in range(k + 1)) for k in range(8)]
        times = " + ".join(f"(case when {number.format(digest)} / 4294967296.0 >= {c!r} then 1 else 0 end)" for c in cdf)
        return f"{name}2 as (select * from (select *, {times} as w from {name}1) where w > 0)"
    if draw == "replacement":
        pick = number.format(f"md5('42p:{name}:again:' || cast(b as varchar) || '|' || cast(h as varchar) || '|' || cast(i as varchar))")
        return f"""{name}p as (select b, h, {pick} % cell + 1 as pos, count(*) as w from (select b, h, cell, unnest(range(1, cast(greatest(2, ceil(cell * {f2})) as bigint) + 1)) as i from (select b, h, count(*) as cell from {name}1 group by b, h)) group by all),
{name}2 as (select x.*, w from ({ranked}) x join {name}p using (b, h, pos))"""
    if draw in ("equal", "neyman"):
        share = "1.0 / count(*) over ()" if draw == "equal" else "(n1 * sd + 1e-12) / sum(n1 * sd + 1e-12) over ()"
        return f"""{name}a as (select h, least(n1, greatest(2, cast(round(ceil(sum(n1) over () * {f2}) * {share}) as bigint))) as n_h from (select h, count(*) as n1, coalesce(stddev_pop(x), 0) as sd from {name}1 group by h)),
{name}2 as (select x.*, 1 as w from ({ranked}) x join {name}a using (h) where pos <= n_h)"""
    return f"{name}2 as (select *, 1 as w from ({ranked}) where pos <= greatest(2, ceil(cell * {f2})))"


def join_cte(r: dict, s: dict, form: str, m: int, n_r: str, n_s: str, f2: float = 1.0, group_side: str = "a", draw: str = "proportional") -> str:
    """Both phases and the stratum statistics ``st`` with sizes. r, s: sql of a relation (b, k, x, g, rid) and of its block ids."""
    cte = []
    for name, side, n in (("r", r, n_r), ("s", s, n_s)):
        cte.append(f"""{name}0 as (select *, coalesce(cast('0x' || substr(md5(k), 1, 8) as bigint) % {m}, {m}) as h from ({side['rows']})), {name}man as (select distinct b from ({side['blocks']})), {name}nb as (select count(*) as big from {name}man),
{name}rk as (select b, row_number() over (order by md5('42{name}:' || cast(b as varchar)), b) as rk from {name}man),
{name}1 as (select {name}0.* from {name}0 join {name}rk using (b) where rk <= {n}),
{_draw_sql(name, m, f2, draw)},
k{name} as (select h, k, g, cast(sum(w) as double) as c, sum(w * cast(coalesce(x, 0) as double)) as x1, sum(w * cast(coalesce(x, 0) as double) * coalesce(x, 0)) as x2 from {name}2 where k is not null group by h, k, g),
z{name} as (select h, n1{name}, coalesce(n2{name}, 0) as n2{name} from (select h, count(*) as n1{name} from {name}1 group by h) left join (select h, sum(w) as n2{name} from {name}2 group by h) using (h))""")
    total, q_r, q_s, q_p = _PAIRS[form]
    cte.append(f"""stat as (select a.h, {group_side}.g, sum({total}) as s, sum({q_r}) as q_r, sum({q_s}) as q_s, sum({q_p}) as q_p from kr a join ks b on a.h = b.h and a.k = b.k group by all),
st as (select stat.*, n1r, n1s, cast(n2r as double) as nr, cast(n2s as double) as ns from stat join zr using (h) join zs using (h)),
parts as (select *, s / (nr * ns) as mean_h, greatest(q_r / (ns * ns * nr) - pow(s / (nr * ns), 2), 0) as v_r, greatest(q_s / (nr * nr * ns) - pow(s / (nr * ns), 2), 0) as v_s from st)""")
    return ",\n".join(cte)


def join_sql(r: dict, s: dict, form: str, m: int, share: tuple[str, str], name: str, f2: float = 1.0, group_side: str = "a", half: str = "z * sqrt(var)", digits: tuple[int, int] = (3, 1), draw: str = "proportional", weight: str = "product", variance: str = "plain") -> str:
    """Estimate and half-width of a SUM over a join; ``share``: blocks of either side, as SQL of rnb.big and snb.big.

    ``weight``: 'product', 'known' or 'ratio_known_n'; ``variance``: 'plain',
    'pairs' (pair correction), 'fpc' or 'first_phase'.
    """
    n_r, n_s = f"(select {share[0]} from rnb)", f"(select {share[1]} from snb)"
    half = half.replace("z", str(Z), 1)
    fr, fs = f"({n_r} / (select cast(big as double) from rnb))", f"({n_s} / (select cast(big as double) from snb))"
    pop = "(select sum(cast(wr as double) * ws) from pop)"
    w = {
        "product": f"cast(n1r as double) * n1s / ({fr} * {fs})",
        "known": "(select cast(wr as double) * ws from pop where pop.h = parts.h)",
        "ratio_known_n": f"{pop} * cast(n1r as double) * n1s / (select sum(cast(n1r as double) * n1s) from zr join zs using (h))",
    }[weight]
    s2 = "v_r / nr + v_s / ns"
    if variance == "fpc":
        s2 = f"v_r / nr * greatest(1 - {fr} * nr / n1r, 0) + v_s / ns * greatest(1 - {fs} * ns / n1s, 0)"
    if variance == "pairs":
        s2 = f"greatest({s2} - greatest(coalesce((q_p / (nr * ns) - mean_h * mean_h - v_r - v_s) / nullif(1 - 1 / nr - 1 / ns, 0), 0), 0) / (nr * ns), 0)"
    var, more = f"w * w * ({s2})", ""
    if variance == "first_phase":
        rv = [f"select h, greatest(sum(n * n) - sum(n) * sum(n) / {n}, 0) / ({n} - 1) * {n} * (1 - {f}) / (sum(n) * sum(n)) as rv{x} from (select b, h, cast(count(*) as double) as n from {x}1 group by b, h) group by h" for x, n, f in (("r", n_r, fr), ("s", n_s, fs))]
        more = f" join ({rv[0]}) using (h) join ({rv[1]}) using (h)"
        var += " + pow(w * mean_h, 2) * (rvr + rvs)"
    return f"""with {join_cte(r, s, form, m, n_r, n_s, f2, group_side, draw)},
pop as (select h, wr, ws from (select h, count(*) as wr from r0 group by h) join (select h, count(*) as ws from s0 group by h) using (h)),
tot as (select g, sum(w * mean_h) as est, sum({var}) as var, sum(nr + ns) as n from (select *, {w} as w from parts){more} group by g)
select g as {name}, cast(n as bigint) as n_units, round(est, {digits[0]}) as estimate, round({half}, {digits[1]}) as half_width from tot"""


def join_curve_sql(r: dict, s: dict, form: str, m: int, name: str, every: int = 2, fpc: bool = False, digits: tuple[int, int] = (6, 1)) -> str:
    """Estimate and half-width of a SUM over a join at every step, without a second phase; 0 wide at the end."""
    cte = [
        f"""{x}0 as (select *, coalesce(cast('0x' || substr(md5(k), 1, 8) as bigint) % {m}, {m}) as h from ({side['rows']})), {x}man as (select distinct b from ({side['blocks']})), {x}nb as (select cast(count(*) as double) as big from {x}man),
{x}rk as (select b, row_number() over (order by md5('42{x}:' || cast(b as varchar)), b) as rk from {x}man)"""
        for x, side in (("r", r), ("s", s))
    ]
    last = -(-100 // every)
    upto = {x: f"greatest(1, cast(ceil((select big from {x}nb) * least(100, step * {every}) / 100.0 - 1e-9) as bigint))" for x in "rs"}
    cte.append(f"steps as (select step, {upto['r']} as nr, {upto['s']} as ns from (select unnest(range(1, {last + 1})) as step))")
    for x in "rs":
        cte.append(f"""{x}1 as (select step, {x}0.* from {x}0 join {x}rk using (b) join steps on rk <= n{x}),
k{x} as (select step, h, k, g, cast(count(*) as double) as c, sum(cast(coalesce(x, 0) as double)) as x1, sum(cast(coalesce(x, 0) as double) * coalesce(x, 0)) as x2 from {x}1 where k is not null group by step, h, k, g),
z{x} as (select step, h, cast(count(*) as double) as n{x} from {x}1 group by step, h)""")
    total, q_r, q_s, _ = _PAIRS[form]
    shrink = {x: f"greatest(1 - f{x}, 0)" if fpc else "1" for x in "rs"}
    cte.append(f"""stat as (select a.step, a.h, a.g, sum({total}) as s, sum({q_r}) as q_r, sum({q_s}) as q_s from kr a join ks b on a.step = b.step and a.h = b.h and a.k = b.k group by all),
parts as (select stat.step, g, zr.nr, zs.ns, s / (zr.nr * zs.ns) as mean_h, st.nr / (select big from rnb) as fr, st.ns / (select big from snb) as fs,
 greatest(q_r / (zs.ns * zs.ns * zr.nr) - pow(s / (zr.nr * zs.ns), 2), 0) as v_r, greatest(q_s / (zr.nr * zr.nr * zs.ns) - pow(s / (zr.nr * zs.ns), 2), 0) as v_s
 from stat join zr on stat.step = zr.step and stat.h = zr.h join zs on stat.step = zs.step and stat.h = zs.h join steps st on stat.step = st.step),
tot as (select step, g, sum(nr * ns / (fr * fs) * mean_h) as est, sum(pow(nr * ns / (fr * fs), 2) * (v_r / nr * {shrink['r']} + v_s / ns * {shrink['s']})) as var, sum(nr + ns) as n from parts group by step, g)""")
    joined = ",\n".join(cte)
    return f"""with {joined} select cast(step as int) as step, g as {name}, cast(n as bigint) as n_units, round(est, {digits[0]}) as estimate,
 case when step = {last} then 0.0 else round({Z} * sqrt(var), {digits[1]}) end as half_width from tot"""
