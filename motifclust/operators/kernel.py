"""The push and the sweep on arrays: what runs inside one task for one seed.

Active nodes of a round are treated all at once, on the state at the round's
start, so results depend on nothing but the graph, the seed and the parameters.
In fixed point one unit is 10^-12 of the mass; floors stay with the pusher, so
mass is conserved to the last unit and every engine gets the same integers.
"""

from __future__ import annotations

from collections.abc import Callable, Iterator
from dataclasses import dataclass, field

import numpy as np

UNIT = 10**12
#: The walk probability enters fixed point as a ratio over this number.
RATIO = 1_000_000
#: Largest weight for which shares stay within 63 bits.
MOST_WEIGHT = 9_000_000


def _ranks(nodes: np.ndarray, ids: np.ndarray) -> np.ndarray:
    """Places of ``ids`` in ``nodes``: by a table where the ids lie close together."""
    if not len(ids) or int(nodes[-1]) - int(nodes[0]) >= 4 * len(ids):
        return np.searchsorted(nodes, ids)
    table = np.zeros(int(nodes[-1]) - int(nodes[0]) + 1, np.int32)
    table[nodes - nodes[0]] = np.arange(len(nodes), dtype=np.int32)
    return table[ids - nodes[0]]


def _in_order(row: np.ndarray, near: np.ndarray, weight: np.ndarray, n: int) -> tuple[np.ndarray, np.ndarray, np.ndarray]:
    """(start of each row, neighbours, weights), by row and neighbour.

    Whole entries are sorted as one number where 63 bits hold them, in place: much quicker than sorting places,
    and the driver, which holds all entries at this moment, holds fewer copies of them.
    """
    bits = int(weight.max()).bit_length() if len(weight) and weight.min() >= 0 else 63
    if n * n << bits >= 1 << 63:
        order = np.lexsort((near, row))
        return np.searchsorted(row[order], np.arange(n + 1)), near[order].astype(np.int32), weight[order].astype(np.int32)
    key = row.astype(np.int64)
    key *= n
    key += near
    key <<= bits
    key += weight
    key.sort()
    start = np.searchsorted(key, np.arange(n + 1) * n << bits)
    weight = np.empty(len(key), np.int32)
    np.bitwise_and(key, (1 << bits) - 1, out=weight, casting="unsafe")
    key >>= bits
    key %= max(n, 1)
    return start, key.astype(np.int32), weight


@dataclass
class Csr:
    """A weighted graph by rows; ``nodes`` are the ids, in ascending order. An entry takes 8 bytes."""

    nodes: np.ndarray
    start: np.ndarray
    near: np.ndarray
    weight: np.ndarray
    wdeg: np.ndarray
    total: int
    dense: Columns | None = field(default=None, repr=False, compare=False)
    dense_rounds: int = field(default=0, repr=False, compare=False)
    most: tuple[int, bool] | None = field(default=None, repr=False, compare=False)

    @staticmethod
    def build(u: np.ndarray, v: np.ndarray, weight: np.ndarray, total: int | None = None) -> Csr:
        if len(weight) and weight.max() > MOST_WEIGHT:
            raise OverflowError("a weight is too large for fixed point in 64 bits")
        nodes = np.union1d(np.unique(u), np.unique(v))
        start, near, weight = _in_order(_ranks(nodes, u), _ranks(nodes, v), weight, len(nodes))
        wdeg, filled = np.zeros(len(nodes), np.int64), np.flatnonzero(np.diff(start))
        if len(filled):
            wdeg[filled] = np.add.reduceat(weight, start[filled], dtype=np.int64)
        return Csr(nodes, start, near, weight, wdeg, int(wdeg.sum()) if total is None else total)

    def most_weight(self) -> tuple[int, bool]:
        """(the largest weight, whether all are 1); found once, not once a seed."""
        if self.most is None:
            self.most = (int(self.weight.max()), int(self.weight.min()) == 1 == int(self.weight.max())) if len(self.weight) else (0, False)
        return self.most

    def columns(self) -> Columns:
        """What rounds over all entries read; made once."""
        if self.dense is None:
            self.dense = Columns.of(self)
        return self.dense

    def rows(self, active: np.ndarray) -> tuple[np.ndarray, np.ndarray]:
        """(entry numbers, owner position) of the rows of ``active``."""
        count = self.start[active + 1] - self.start[active]
        return self.entries(active, count), np.repeat(np.arange(len(active)), count)

    def entries(self, active: np.ndarray, count: np.ndarray) -> np.ndarray:
        """Numbers of the ``count`` entries of each row of ``active``."""
        kind = np.int32 if len(self.near) < 1 << 31 else np.int64
        out = np.repeat((self.start[active] - (np.cumsum(count) - count)).astype(kind), count)
        out += np.arange(len(out), dtype=kind)
        return out


@dataclass
class Columns:
    """Entries for rounds over all of them. Entries of one node with one weight carry equal shares: they are one slot.

    ``from_slot`` has the slot of every entry in the order of the nodes that gain, so that gains are sums of
    neighbouring numbers; ``parts`` cuts it (first and last gaining node, first and last entry).
    """

    owner: np.ndarray
    weight: np.ndarray
    wdeg: np.ndarray
    times: np.ndarray
    filled: np.ndarray
    first: np.ndarray
    gaining: np.ndarray
    begin: np.ndarray
    from_slot: np.ndarray
    parts: list[tuple[int, int, int, int]]

    @staticmethod
    def of(g: Csr) -> Columns:
        count = np.diff(g.start)
        owner = np.repeat(np.arange(len(count)), count)
        key = owner * (g.most_weight()[0] + 1) + g.weight
        order = np.argsort(key, kind="stable")
        new = np.flatnonzero(np.diff(key[order], prepend=-1))
        slot = np.empty(len(key), np.int64)
        slot[order] = np.repeat(np.arange(len(new)), np.diff(new, append=len(key)))
        mine, times = owner[order[new]], np.diff(new, append=len(key)).astype(float)
        filled = np.flatnonzero(count)
        from_slot = slot[np.argsort(g.near, kind="stable")]
        gains = np.bincount(g.near, minlength=len(count))
        gaining = np.flatnonzero(gains)
        ends = np.cumsum(gains[gaining])
        cuts = np.unique(np.append(np.searchsorted(ends, np.arange(0, len(key), PART)), len(ends))).tolist()
        begin = ends - gains[gaining]
        parts = [(i, j, int(begin[i]), int(ends[j - 1])) for i, j in zip(cuts[:-1], cuts[1:], strict=True)]
        return Columns(mine, g.weight[order[new]].astype(float), g.wdeg[mine].astype(float), times, filled, np.searchsorted(mine, filled), gaining, begin, from_slot, parts)


def _distinct(x: np.ndarray) -> np.ndarray:
    """The values of ``x``, ascending; for a few thousand of them a sort is quicker than a table of hashes."""
    x = np.sort(x)
    return x[np.flatnonzero(np.diff(x, prepend=x[:1] - 1))]


@dataclass
class Work:
    pushes: int = 0
    pushed_degree: int = 0
    rounds: int = 0
    support: int = 0
    missing: list[int] = field(default_factory=list)
    touched: list[np.ndarray] = field(default_factory=list)

    def nodes(self) -> np.ndarray:
        """Positions of all nodes that a push has reached, ascending."""
        if len(self.touched) != 1:
            self.touched = [_distinct(np.concatenate(self.touched))] if self.touched else [np.empty(0, np.int64)]
        return self.touched[0]

    def reach(self, nodes: np.ndarray) -> None:
        self.touched.append(nodes)
        if sum(map(len, self.touched[1:])) > 4 * len(self.touched[0]) + 4096:
            self.nodes()


def eps_units(eps: float) -> int:
    """A tolerance as whole units, rounded once."""
    return max(1, int(np.floor(eps * UNIT + 1e-9)))


def _first_active(r: np.ndarray, keep: float, wdeg: np.ndarray, work: Work) -> np.ndarray:
    """Active nodes among those reached so far; a state that was not made here is looked through once."""
    if not work.touched:
        work.touched.append(np.flatnonzero(r))
    reached = work.nodes()
    return reached[(r[reached] >= keep * wdeg[reached]) & (wdeg[reached] > 0)]


#: Entries of rows that are looked at together: what is made of them stays in the cache, and in memory that is used again.
PART = 1 << 15
#: Mean length from which rows are copied one by one, and not entry by entry.
LONG_ROW = 32


def _parts(g: Csr, rows: np.ndarray, count: np.ndarray, size: int) -> Iterator[tuple[int, int, np.ndarray, np.ndarray | None]]:
    """(first, last, neighbours, weights) of parts of ``rows`` with about ``size`` entries each; a longer row is a part of its own. Weights that are all 1: None."""
    same = g.most_weight()[1]
    ends = np.cumsum(count)
    if not len(ends) or not ends[-1]:
        return
    cuts = np.unique(np.append(np.searchsorted(ends, np.arange(0, ends[-1], size)), len(rows))).tolist()
    for i, j in zip(cuts[:-1], cuts[1:], strict=True):
        if int(count[i:j].sum()) >= LONG_ROW * (j - i):
            at = [slice(x, y) for x, y in zip(g.start[rows[i:j]].tolist(), g.start[rows[i:j] + 1].tolist(), strict=True)]
            yield i, j, np.concatenate([g.near[x] for x in at]), None if same else np.concatenate([g.weight[x] for x in at])
        else:
            entry = g.entries(rows[i:j], count[i:j])
            yield i, j, g.near[entry], None if same else g.weight[entry]


def _by_row(values: np.ndarray, count: np.ndarray) -> np.ndarray:
    """Sums of ``values``, which lie row after row, ``count`` of each; whole numbers."""
    out, filled = np.zeros(len(count), np.int64), count > 0
    if len(values):
        kind = float if values.dtype.kind == "f" else np.int64
        out[filled] = np.add.reduceat(values, (np.cumsum(count) - count)[filled], dtype=kind)
    return out


def _send_rows(g: Csr, active: np.ndarray, rest: np.ndarray, exact: bool) -> tuple[np.ndarray, np.ndarray, np.ndarray]:
    """(sent by each active node, nodes reached, what each gains), from the rows of the active nodes.

    Gains are counted over all nodes only where about as many entries move. ``exact``: doubles hold all
    whole numbers that occur, and any order of adding gives the same sums.
    """
    n, count, wdeg = len(g.nodes), g.start[active + 1] - g.start[active], g.wdeg[active]
    over_all = 4 * int(count.sum()) >= n
    sent, gained, found = np.zeros(len(active), np.int64), np.zeros(n if over_all else 0), []
    once, half = rest.astype(float), wdeg.astype(float)
    for i, j, near, weight in _parts(g, active, count, max(PART, n)):
        if weight is None:
            each = rest[i:j] // wdeg[i:j]
            sent[i:j], share = each * count[i:j], np.repeat(each.astype(float), count[i:j])
        elif exact:
            share = np.repeat(once[i:j], count[i:j])
            share *= weight
            share /= np.repeat(half[i:j], count[i:j])
            np.floor(share, out=share)
        else:
            share = np.repeat(rest[i:j], count[i:j]) * weight // np.repeat(wdeg[i:j], count[i:j])
        if weight is not None:
            sent[i:j] = _by_row(share, count[i:j])
        if over_all:
            gained += np.bincount(near, weights=share, minlength=n)
        else:
            found.append((near, share))
    if over_all:
        reached = np.flatnonzero(gained)
        return sent, reached, gained[reached].astype(np.int64)
    near, share = (np.concatenate(x) for x in zip(*found, strict=True)) if found else (np.empty(0, np.int32), np.empty(0))
    return sent, *(x.astype(np.int64) for x in _gains(near, share, n))


def _gains(near: np.ndarray, share: np.ndarray, n: int) -> tuple[np.ndarray, np.ndarray]:
    """(nodes reached, what each gains): by counting over all n nodes only where about as many entries move."""
    if 4 * len(near) >= n:
        gained = np.bincount(near, weights=share, minlength=n)
        reached = np.flatnonzero(gained)
        return reached, gained[reached]
    reached, which = np.unique(near, return_inverse=True)
    return reached, np.bincount(which, weights=share, minlength=len(reached))


def _union(a: np.ndarray, b: np.ndarray, n: int) -> np.ndarray:
    if 64 * (len(a) + len(b)) < n:
        return _distinct(np.concatenate([a, b]))
    mark = np.zeros(n, bool)
    mark[a] = mark[b] = True
    return np.flatnonzero(mark)


def _counted(g: Csr, r: np.ndarray, keep: int, active: np.ndarray, reached: np.ndarray, work: Work) -> np.ndarray:
    """Note a round's work; the next round's active nodes."""
    work.pushes += len(active)
    work.pushed_degree += int(g.wdeg[active].sum())
    work.rounds += 1
    work.reach(reached)
    return reached[(r[reached] >= keep * g.wdeg[reached]) & (g.wdeg[reached] > 0)]


#: Entries up to which a graph may have ``Columns`` (8 bytes for an entry and 32 for a slot).
DENSE_ENTRIES = 4_000_000
#: Rounds of most entries after which the columns are worth their sorting.
ROUNDS_BEFORE = 8
#: Below this product the quotient of two doubles, rounded down, is the quotient of the whole numbers.
EXACT = 2.0**52


def _send_all(g: Csr, active: np.ndarray, rest: np.ndarray) -> tuple[np.ndarray, np.ndarray]:
    """(sent by each active node, gained by every node) in a round of most entries: all of them, the inactive with nothing to send."""
    n = len(g.nodes)
    gained = np.zeros(n)
    g.dense_rounds += 1
    if g.dense_rounds <= ROUNDS_BEFORE:
        sent, reached, more = _send_rows(g, active, rest, True)
        gained[reached] = more
        return sent, gained.astype(np.int64)
    c = g.columns()
    left = np.zeros(n)
    left[active] = rest
    share = left[c.owner]
    share *= c.weight
    share /= c.wdeg
    np.floor(share, out=share)
    held = np.empty(max((y - x for _, _, x, y in c.parts), default=0))
    for i, j, x, y in c.parts:  # all slots exist; "wrap" only spares the look at them before the copy
        gained[c.gaining[i:j]] = np.add.reduceat(share.take(c.from_slot[x:y], mode="wrap", out=held[: y - x]), c.begin[i:j] - x)
    share *= c.times
    sent = np.zeros(n)
    sent[c.filled] = np.add.reduceat(share, c.first)
    return sent[active].astype(np.int64), gained.astype(np.int64)


def push_fixed(g: Csr, p: np.ndarray, r: np.ndarray, eps: float, walk_prob: float, work: Work, known: np.ndarray | None = None, max_rounds: int = 1_000_000) -> bool:
    """Push in place until no node is active; False if an active node's row is not ``known``.

    A round looks only at the nodes that the round before has reached, so its work does
    not depend on the size of the graph.
    """
    keep, walk = eps_units(eps), int(round(walk_prob * RATIO))
    most = float(g.most_weight()[0])
    active = _first_active(r, keep, g.wdeg, work)
    for _ in range(max_rounds):
        if not len(active):
            return True
        if known is not None and not known[active].all():
            work.missing = g.nodes[active[~known[active]]].tolist()
            return False
        half = keep * g.wdeg[active] // 2
        excess = r[active] - half
        bank = excess * (RATIO - walk) // RATIO if excess.max() < 2**43 else np.array([int(x) * (RATIO - walk) // RATIO for x in excess], np.int64)
        rest = excess - bank
        exact = float(rest.max()) * most < EXACT
        if exact and len(g.near) <= DENSE_ENTRIES and 3 * int((g.start[active + 1] - g.start[active]).sum()) >= len(g.near):
            sent, gained = _send_all(g, active, rest)
            r[active] = half + rest - sent
            p[active] += bank
            r += gained
            mark = gained > 0
            mark[active] = True
            reached = np.flatnonzero(mark)
            active = _counted(g, r, keep, active, reached, work)
            continue
        sent, reached, gained = _send_rows(g, active, rest, exact)
        p[active] += bank
        r[active] = half + rest - sent
        r[reached] += gained
        active = _counted(g, r, keep, active, _union(reached, active, len(r)), work)
    raise RuntimeError(f"the push did not end in {max_rounds} rounds")


def push_float(g: Csr, p: np.ndarray, r: np.ndarray, eps: float, walk_prob: float, work: Work, known: np.ndarray | None = None, max_rounds: int = 1_000_000) -> bool:
    active = _first_active(r, eps, g.wdeg, work)
    for _ in range(max_rounds):
        if not len(active):
            return True
        if known is not None and not known[active].all():
            work.missing = g.nodes[active[~known[active]]].tolist()
            return False
        half = eps * g.wdeg[active] / 2
        excess = r[active] - half
        p[active] += (1 - walk_prob) * excess
        r[active] = half
        entry, owner = g.rows(active)
        reached, gained = _gains(g.near[entry], walk_prob * excess[owner] * g.weight[entry] / g.wdeg[active][owner], len(r))
        r[reached] += gained
        work.pushes += len(active)
        work.pushed_degree += int(g.wdeg[active].sum())
        work.rounds += 1
        reached = _union(reached, active, len(r))
        work.reach(reached)
        active = reached[(r[reached] >= eps * g.wdeg[reached]) & (g.wdeg[reached] > 0)]
    raise RuntimeError(f"the push did not end in {max_rounds} rounds")


def sweep(g: Csr, p: np.ndarray, reached: np.ndarray | None = None, chosen: Callable[[np.ndarray], int] | None = None) -> tuple[np.ndarray, np.ndarray, np.ndarray, np.ndarray]:
    """(order, cut, vol, phi) of all prefixes of the nodes with a score (all of them in ``reached``, ascending), best ratio first, ties by id.

    With ``chosen`` the prefixes end where it names one (0: none) that those after it cannot change.
    """
    found = np.flatnonzero(p > 0) if reached is None else reached[p[reached] > 0]
    found = found[g.wdeg[found] > 0]
    order = found[np.lexsort((found, -np.round(p[found] / g.wdeg[found] / (UNIT if p.dtype.kind == "i" else 1), 18)))]
    count = g.start[order + 1] - g.start[order]
    table = 4 * int(count.sum()) >= len(p)  # a table of all nodes costs less than a search for every entry
    if table:
        rank = np.full(len(p), len(order), np.int32)
        rank[order] = np.arange(len(order), dtype=np.int32)
    else:
        rank = np.empty(len(found), np.int32)
        rank[np.searchsorted(found, order)] = np.arange(len(order), dtype=np.int32)
    gained, vol = np.zeros(len(order), np.int64), np.cumsum(g.wdeg[order])
    side = np.minimum(vol, g.total - vol)
    ratio = lambda cut: np.where(side[: len(cut)] > 0, cut / np.maximum(side[: len(cut)], 1), np.nan)
    for i, j, near, weight in _parts(g, order, count, PART):
        owner = np.repeat(np.arange(i, j, dtype=np.int32), count[i:j])
        if table:
            later = rank.take(near, mode="wrap") > owner  # all places exist; "wrap" only spares the look at them before the copy
        else:
            at = np.minimum(np.searchsorted(found, near), max(len(found) - 1, 0))
            later = (found[at] != near) | (rank[at] > owner)
        gained[i:j] = 2 * _by_row(later, count[i:j]) - count[i:j] if weight is None else _by_row(np.where(later, weight, -weight), count[i:j])
        if chosen and j < len(order) and chosen(phi := ratio(cut := np.cumsum(gained[:j]))):
            return order[:j], cut, vol[:j], phi
    cut = np.cumsum(gained)
    return order, cut, vol, ratio(cut)


def first_minimum(phi: np.ndarray, allowed: np.ndarray) -> int:
    """Length of the first prefix that no neighbour undercuts (0: none)."""
    v = np.where(np.isnan(phi), np.inf, phi)
    before, after = np.concatenate([[np.inf], v[:-1]]), np.concatenate([v[1:], [np.inf]])
    local = np.flatnonzero(allowed & (v < after) & (v <= before))
    return int(local[0]) + 1 if len(local) else 0


def settled(rule: str, min_size: int = 1, max_size: int | None = None) -> Callable[[np.ndarray], int] | None:
    """For ``sweep``: the prefix that ``choose`` takes whatever follows, once its successor is known; None if the rule needs all."""
    if rule != "first_local_min":
        return None

    def chosen(phi: np.ndarray) -> int:
        k = first_minimum(phi, _allowed(phi, min_size, max_size))
        return k if k < len(phi) else 0

    return chosen


def _allowed(phi: np.ndarray, min_size: int, max_size: int | None) -> np.ndarray:
    ok = np.arange(1, len(phi) + 1)
    return ~np.isnan(phi) & (ok >= min_size) & (ok <= (max_size or len(phi)))


def choose(phi: np.ndarray, rule: str, min_size: int = 1, max_size: int | None = None) -> int:
    """Length of the chosen prefix (0: none)."""
    allowed = _allowed(phi, min_size, max_size)
    if not allowed.any():
        return 0
    if rule == "first_local_min" and (k := first_minimum(phi, allowed)):
        return k
    return int(np.flatnonzero(allowed)[np.argmin(phi[allowed])]) + 1
