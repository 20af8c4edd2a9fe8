"""DuckDB twins of the mesh methods, by other algorithms than the engine's.

Curves are expanded geometrically from position to cell and joined on the cell, ranks come from one window over all
blocks, and boundaries from a plain self-join of all points.
"""

from __future__ import annotations

from curvemesh.functions import motifs
from curvemesh.spec import CurveSpec


def mask(nx: int, ny: int, name: str = "mask") -> str:
    return f"""{name}_ell as (
  select cast({nx} as bigint) * (8 + 19 * n_regionkey + (7 * n_nationkey) % 13) // 100 as cx, cast({ny} as bigint) * (6 + (29 * n_nationkey) % 89) // 100 as cy,
         cast({nx} as bigint) * (5 + n_nationkey % 4) // 100 as rx, cast({ny} as bigint) * (6 + n_nationkey % 4) // 100 as ry from nation
), {name} as (
  select x, y from (select i % {nx} as x, i // {nx} as y from range({nx * ny}) t(i)) c
  where not exists (select 1 from {name}_ell where (x - cx) * (x - cx) * ry * ry + (y - cy) * (y - cy) * rx * rx <= rx * rx * ry * ry)
)"""


def curve(spec: CurveSpec, name: str = "curve") -> str:
    """CTEs that end in ``name(x, y, k)``, one level a step."""
    out = [f"{name}_0 as (select cast(0 as bigint) as x, cast(0 as bigint) as y, cast(0 as bigint) as k, 0 as s)"]
    for i, radix in enumerate(spec.factors):
        rows = ", ".join(f"({s},{r},{x},{y},{n})" for s, r, x, y, n in motifs.children(radix))
        out.append(f"{name}_m{i}(s, r, cx, cy, n) as (values {rows})")
        out.append(f"{name}_{i + 1} as (select a.x * {radix} + cx as x, a.y * {radix} + cy as y, a.k * {radix * radix} + r as k, n as s from {name}_{i} a join {name}_m{i} m on a.s = m.s)")
    out.append(f"{name} as (select x, y, k from {name}_{len(spec.factors)})")
    return ", ".join(out)


def blocks(bsx: int, bsy: int, points: str = "mask", name: str = "blocks") -> str:
    return f"{name} as (select x // {bsx} as block_x, y // {bsy} as block_y, count(*) as n_active from {points} group by 1, 2)"


def ranked(blocks_: str = "blocks", curve_: str = "curve", name: str = "ranked") -> str:
    return f"{name} as (select b.*, k as curve_key, row_number() over (order by k) - 1 as rank, count(*) over () as n_total from {blocks_} b join {curve_} c on b.block_x = c.x and b.block_y = c.y)"


def parts_equal(p: int, name: str = "parts") -> str:
    return f"{name} as (select *, cast(rank * {p} // n_total as int) as part from ranked)"


def parts_chunk(b: int, name: str = "parts") -> str:
    return f"{name} as (select *, cast(rank // {b} as int) as part from ranked)"


def sfc(nx: int, ny: int, bsx: int, bsy: int, *, p: int | None = None, b: int = 1) -> str:
    """Mask, curve, blocks and parts of one curve partition."""
    spec = CurveSpec.of(nx // bsx)
    return ", ".join([mask(nx, ny), curve(spec), blocks(bsx, bsy), ranked(), parts_equal(p) if p else parts_chunk(b)])


def points_sfc(bsx: int, bsy: int, name: str = "pts") -> str:
    return f"{name} as (select m.x, m.y, p.part from mask m join parts p on m.x // {bsx} = p.block_x and m.y // {bsy} = p.block_y)"


def points_cart(nx: int, ny: int, px: int, py: int, name: str = "pts", numbering: str = "x") -> str:
    i, j = f"x // {nx // px}", f"y // {ny // py}"
    return f"{name} as (select x, y, cast({f'({j}) * {px} + {i}' if numbering == 'x' else f'({i}) * {py} + {j}'} as int) as part from mask)"


def cross(points: str = "pts", name: str = "cross_e", g: int = 1) -> str:
    return f"""{name}_ask as (
  select distinct part, x + i - {g} as x, y + j - {g} as y from {points}, range({2 * g + 1}) r(i), range({2 * g + 1}) s(j)
), {name} as (select a.part, b.part as halo_part, b.x, b.y from {name}_ask a join {points} b on a.x = b.x and a.y = b.y where a.part <> b.part)"""


def volume(points: str = "pts", edges: str = "cross_e", name: str = "vol") -> str:
    return f"""{name} as (
  select a.part, n_active, coalesce(n, 0) as n_halo, coalesce(n, 0) * 8 as spcv from (select part, count(*) as n_active from {points} group by part) a
  left join (select part, count(*) as n from {edges} group by part) h on a.part = h.part
)"""


def with_(*ctes: str) -> str:
    return "with " + ", ".join(ctes) + "\n"
