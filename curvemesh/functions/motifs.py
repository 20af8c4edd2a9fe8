"""Level-1 motifs of the three curves and their state tables.

A motif of radix k visits k × k children from the lower-left to the lower-right corner of its
square. A child is traversed between two of its own adjacent corners, so it is the motif again under
one of eight orientations, each named by its entry and exit corner.
"""

from __future__ import annotations

from functools import lru_cache

# Children in visit order, cell x and y, entry corner, exit corner (corner bits are x, y).
VISITS = {
    2: "00:00>01 01:00>10 11:00>10 10:11>10",
    3: "00:00>01 01:00>01 02:00>10 12:00>10 22:00>10 21:11>01 11:11>10 10:11>10 20:00>10",
    5: (
        "00:00>10 10:00>01 11:00>01 01:11>01 02:00>10 12:00>01 13:00>01 03:11>01 04:00>10 14:00>10 "
        "24:00>10 23:11>10 22:11>10 21:11>10 20:11>10 30:00>01 31:00>01 32:00>01 33:00>01 34:00>10 "
        "44:00>10 43:11>10 42:11>10 41:11>10 40:11>10"
    ),
}

Corner = tuple[int, int]


def visits(radix: int) -> list[tuple[Corner, Corner, Corner]]:
    """``(cell, entry, exit)`` of the children in visit order."""
    pair = lambda s: (int(s[0]), int(s[1]))
    return [(pair(v[:2]), pair(v[3:5]), pair(v[6:8])) for v in VISITS[radix].split()]


def orientations() -> list[tuple[Corner, Corner]]:
    """The eight (entry, exit) pairs of adjacent corners; the motif itself is the first."""
    corners = [(x, y) for x in (0, 1) for y in (0, 1)]
    found = [(a, b) for a in corners for b in corners if abs(a[0] - b[0]) + abs(a[1] - b[1]) == 1]
    return sorted(found, key=lambda p: (p != ((0, 0), (1, 0)), p))


def _axes(entry: Corner, exit_: Corner) -> tuple[Corner, Corner]:
    """Images of the motif's x and y directions."""
    u = (exit_[0] - entry[0], exit_[1] - entry[1])
    v = (0, 1 - 2 * entry[1]) if u[0] else (1 - 2 * entry[0], 0)
    return u, v


@lru_cache(maxsize=None)
def children(radix: int) -> tuple[tuple[int, int, int, int, int], ...]:
    """``(state, rank, x, y, next_state)`` of all children in all orientations."""
    states = orientations()
    out = []
    for s, (entry, exit_) in enumerate(states):
        u, v = _axes(entry, exit_)
        place = lambda c, scale: tuple(entry[i] * scale + c[0] * u[i] + c[1] * v[i] for i in (0, 1))  # noqa: B023, E731
        for rank, (cell, a, b) in enumerate(visits(radix)):
            x, y = place(cell, radix - 1)
            out.append((s, rank, x, y, states.index((place(a, 1), place(b, 1)))))
    return tuple(out)


def encode_table(radix: int) -> list[int]:
    """At ``state·k² + x·k + y``: ``8·rank + next state``."""
    table = [0] * (8 * radix * radix)
    for s, rank, x, y, nxt in children(radix):
        table[s * radix * radix + x * radix + y] = 8 * rank + nxt
    return table


def decode_table(radix: int) -> list[int]:
    """At ``state·k² + rank``: ``8·(x·k + y) + next state``."""
    table = [0] * (8 * radix * radix)
    for s, rank, x, y, nxt in children(radix):
        table[s * radix * radix + rank] = 8 * (x * radix + y) + nxt
    return table
