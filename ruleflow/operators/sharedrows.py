"""The waves of `onetask` over relations whose rows are shared sets.

Demands of bound patterns hold products (every source times every value asked for), and dense results repeat the same row for
most values, so both grow with the square of the data while they hold few different rows. Here such a relation maps a key (all arguments
but one) to a set of values of that one argument, its passenger; equal sets are kept once. Joins carry sets as they are, and open one only
where a hypothesis or a head needs its members one by one. Combinations that differ in nothing later used are merged under a weight,
so firings and returns are the exact counts of the plain evaluation, although nothing is enumerated. Where returns need not be counted (`counted`),
demands with new variables are joined after the other hypotheses; facts, waves and firings stay the same.

`passengers` says which predicates are kept so. What this form has no way for raises TooLarge, like a bound that is met: the caller goes on in
another way and nothing is dropped. Emitted are keys with numbers of sets and each set once; readers open them in Spark.
"""

from __future__ import annotations

from math import prod

import numpy as np

from ..plans.joins import join_steps
from ..plans.lang import Atom, Program, Rule, Var
from .onetask import BLOCK, TaskEvaluation, TooLarge, _Facts, _Run, pack, unpack

#: Members of all stored sets, combinations held at once, and steps of joins up to which one task evaluates.
MOST_MEMBERS, MOST_HELD, MOST_STEPS = 150_000_000, 60_000_000, 1_000_000_000
#: Numbers of sets in remembered unions, and masks whose cuts are remembered.
MOST_REMEMBERED, CUTS = 24_000_000, 4
#: The part of MOST_MEMBERS from which sets are looked through for those in no relation, and again when they have doubled since.
SWEEP = 6
#: Members from which a set is kept as bits, the most values that it then spans for each member, and what divides the value of its first bit.
BITS, SPAN, ALIGN = 64, 128, 1 << 13
_LOWEST = (1 << ALIGN) - 1
#: Facts of a concluded box from which it is remembered, how many are, and how many of those that reach into the same range of values.
BOX, BOXES, NEAR = 4096, 2048, 16
#: Members or pairs that are opened at once.
PIECE = 4 * BLOCK


class _Members:
    """The sets as arrays, by number."""

    def __init__(self, pool: Sets):
        self.pool = pool

    def __len__(self) -> int:
        return len(self.pool)

    def __getitem__(self, i: int) -> np.ndarray:
        kept = self.pool.kept[i]
        return self.pool._unpacked(*kept) if isinstance(kept, tuple) else kept


class Sets:
    """Sorted sets of numbers below `count`, equal ones once, by number. 0 is the empty set. Those of BITS members or more that lie close enough are kept as
    (low, bits): member low + i is bit i of one number; low is a multiple of ALIGN, and the first ALIGN bits aren't all zero. So a set costs what it spans, wherever it lies."""

    def __init__(self, count: int):
        self.count, self.kept, self.total = count, [], 0
        self._ids: dict = {}
        self._memo: dict = {}
        self._remember = 0
        self._cuts: dict = {}
        self._sizes = np.zeros(1024, np.int64)
        self.add(np.zeros(0, np.int32))

    def __len__(self) -> int:
        return len(self.kept)

    def add(self, values: np.ndarray) -> int:
        n = len(values)
        if n >= BITS and int(values[-1]) - (int(values[0]) & -ALIGN) < ALIGN + SPAN * n:
            return self._keep(self._packed(values), n)
        values = np.ascontiguousarray(values, np.int32)
        return self._keep(values, n)

    def add_bits(self, low: int, bits: int) -> int:
        if not bits & _LOWEST:
            if not bits:
                return 0
            zeros = ((bits & -bits).bit_length() - 1) & -ALIGN
            low, bits = low + zeros, bits >> zeros
        size = bits.bit_count()
        if size >= BITS and bits.bit_length() <= ALIGN + SPAN * size:
            return self._keep((low, bits), size)
        return self.add(self._unpacked(low, bits))

    @staticmethod
    def _units(values) -> int:
        return values[1].bit_length() >> 5 if isinstance(values, tuple) else len(values)

    def _keep(self, values, size: int) -> int:
        name = values if isinstance(values, tuple) else values.tobytes()
        got = self._ids.get(name)
        if got is None:
            got = self._ids[name] = len(self.kept)
            self.kept.append(values)
            if got == len(self._sizes):
                self._sizes = np.concatenate([self._sizes, np.zeros(got, np.int64)])
            self._sizes[got] = size
            self.total += self._units(values)
            if self.total > MOST_MEMBERS:
                raise TooLarge
        return got

    @staticmethod
    def _packed(values: np.ndarray) -> tuple[int, int]:
        low = int(values[0]) & -ALIGN
        mark = np.zeros(int(values[-1]) - low + 1, bool)
        mark[values - low] = True
        return low, int.from_bytes(np.packbits(mark, bitorder="little").tobytes(), "little")

    @staticmethod
    def _unpacked(low: int, bits: int) -> np.ndarray:
        mark = np.unpackbits(np.frombuffer(bits.to_bytes((bits.bit_length() + 7) // 8, "little"), np.uint8), bitorder="little")
        return (np.flatnonzero(mark) + low).astype(np.int32)

    @property
    def members(self) -> _Members:
        return _Members(self)

    def sweep(self, used: np.ndarray) -> None:
        """Forget all other sets."""
        keep = np.zeros(len(self), bool)
        keep[used] = keep[0] = True
        self._memo.clear()
        self._cuts.clear()
        self._remember = 0
        for i in np.flatnonzero(~keep).tolist():
            values = self.kept[i]
            if values is not None:
                del self._ids[values if isinstance(values, tuple) else values.tobytes()]
                self.total -= self._units(values)
                self.kept[i] = None

    def size(self, ids: np.ndarray) -> np.ndarray:
        return self._sizes[ids]

    def bits(self, i: int) -> tuple[int, int]:
        kept = self.kept[i]
        return kept if isinstance(kept, tuple) else self._packed(kept)

    def forget(self) -> None:
        """What unions and differences were made, once those take much memory: later waves ask for some of them again."""
        if self._remember + 4 * len(self._memo) > MOST_REMEMBERED:
            self._memo.clear()
            self._remember = 0

    def union(self, ids: tuple[int, ...]) -> int:
        if len(ids) == 1:
            return ids[0]
        if ids not in self._memo:
            few, others, low, bits, kept = [], [], -1, 0, self.kept
            for i in ids:
                k = kept[i]
                if type(k) is tuple:
                    if k[0] == low:
                        bits |= k[1]
                    elif low < 0:
                        low, bits = k
                    else:
                        others.append(k)
                else:
                    few.append(k)
            if few:
                every = few[0] if len(few) == 1 else np.sort(np.concatenate(few))
                every = every[np.concatenate([[True], every[1:] != every[:-1]])] if len(every) else every
                if low >= 0 and len(every):
                    others.append(self._packed(every))
            self._remember += len(ids)
            if low < 0:
                self._memo[ids] = self.add(every)
            else:
                for at, more in others:
                    if at < low:
                        low, bits = at, bits << (low - at)
                    bits |= more << (at - low) if at > low else more
                self._memo[ids] = self.add_bits(low, bits)
        return self._memo[ids]

    def first(self, i: int) -> int:
        kept = self.kept[i]
        return kept[0] if isinstance(kept, tuple) else kept[0] if len(kept) else 0

    def _pairwise(self, kind: str, a: np.ndarray, b: np.ndarray, of) -> np.ndarray:
        known = len(self)
        both, back = np.unique(a * known + b, return_inverse=True)
        first, second = np.divmod(both, known)
        out = []
        for x, y in zip(first.tolist(), second.tolist(), strict=True):
            if (kind, x, y) not in self._memo:
                self._memo[kind, x, y] = of(x, y)
            out.append(self._memo[kind, x, y])
        return np.array(out, np.int64)[back]

    def _only(self, x: int, y: int, within: bool) -> int:
        """The set of x's members that are (not) y's."""
        a, b = self.kept[x], self.kept[y]
        if isinstance(a, tuple):
            low, mine = a
            if isinstance(b, tuple):
                at, other = b
            else:  # only what lies in the same range
                b = b[np.searchsorted(b, low) : np.searchsorted(b, low + mine.bit_length())]
                at, other = self._packed(b) if len(b) else (low, 0)
            both = mine & (other if at == low else other << (at - low) if at > low else other >> (low - at))
            return self.add_bits(low, both if within else mine ^ both) if both else 0 if within else x
        if isinstance(b, tuple):
            low, bits = b
            marks = np.frombuffer(bits.to_bytes((bits.bit_length() + 7) // 8, "little"), np.uint8)
            at = a - low
            inside = (at >= 0) & (at < 8 * len(marks))
            at = np.where(inside, at, 0)
            keep = inside & ((marks[at >> 3] >> (at & 7) & 1) == 1)
        else:
            keep = np.isin(a, b, assume_unique=True, kind="sort")
        return self.add(a[keep == within])

    def minus(self, a: np.ndarray, b: np.ndarray) -> np.ndarray:
        return self._pairwise("-", a, b, lambda x, y: 0 if x == y else x if not y or not x else self._only(x, y, False))

    def both(self, a: np.ndarray, b: np.ndarray) -> np.ndarray:
        return self._pairwise("&", a, b, lambda x, y: x if x == y else self._only(x, y, True) if x and y else 0)

    def inside(self, ids: np.ndarray, mask: np.ndarray) -> np.ndarray:
        """The sets of those members that the mask holds; each costs what it spans, however many values the mask has."""
        used, back = np.unique(ids, return_inverse=True)
        marks = np.packbits(mask, bitorder="little").tobytes()
        known = self._cuts.pop(marks, {})
        self._cuts[marks] = known  # the last asked for
        for old in list(self._cuts)[:-CUTS]:
            del self._cuts[old]
        out = [known.get(i, -1) for i in used.tolist()]
        for n, i in enumerate(used.tolist()):
            if out[n] >= 0:
                continue
            kept = self.kept[i]
            out[n] = i
            if isinstance(kept, tuple):
                low, bits = kept
                both = bits & int.from_bytes(marks[low >> 3 : (low + bits.bit_length() + 7) >> 3], "little")
                if both != bits:
                    out[n] = self.add_bits(low, both)
            elif not (keep := mask[kept]).all():
                out[n] = self.add(kept[keep])
            known[i] = out[n]
        out = np.array(out, np.int64)
        return out[back]

    def has(self, ids: np.ndarray, values: np.ndarray) -> np.ndarray:
        used, back = np.unique(ids, return_inverse=True)
        out, order = np.zeros(len(ids), bool), np.argsort(back, kind="stable")
        begins = np.searchsorted(back[order], np.arange(len(used) + 1))
        for first, last in self._pieces(used):
            every = np.repeat(np.arange(first, last) * self.count, self.size(used[first:last])) + self.flat(used[first:last])
            rows = order[begins[first] : begins[last]]
            if len(every):
                wanted = back[rows] * self.count + values[rows]
                out[rows] = every[np.minimum(np.searchsorted(every, wanted), len(every) - 1)] == wanted
        return out

    def _pieces(self, ids: np.ndarray) -> list[tuple[int, int]]:
        """Cuts of the sets (first, last) where those of a piece have bounded size together."""
        if not len(ids):
            return []
        cuts = [0, *(np.flatnonzero(np.diff(np.cumsum(self.size(ids)) // PIECE)) + 1).tolist(), len(ids)]
        return list(zip(cuts[:-1], cuts[1:], strict=True))

    def flat(self, ids: np.ndarray) -> np.ndarray:
        return np.concatenate([self.members[i] for i in ids.tolist()]).astype(np.int64) if len(ids) else np.zeros(0, np.int64)

    def of_groups(self, groups: np.ndarray, values: np.ndarray) -> tuple[np.ndarray, np.ndarray]:
        """(group, set of its values), from pairs."""
        pairs = np.unique(groups * self.count + values)
        groups, values = np.divmod(pairs, self.count)
        cuts = np.flatnonzero(np.diff(groups)) + 1
        return groups[np.concatenate([[0], cuts])] if len(groups) else groups, np.array([self.add(v) for v in np.split(values, cuts)], np.int64) if len(groups) else groups

    def joined(self, keys: np.ndarray, ids: np.ndarray) -> tuple[np.ndarray, np.ndarray]:
        """(key, union of its sets), from pairs; keys ascend."""
        if len(keys) and int(keys.max()) < (1 << 62) // len(self):  # one number for each pair sorts several times faster
            pairs = np.sort(keys * len(self) + ids)
            keys, ids = np.divmod(pairs[np.concatenate([[True], pairs[1:] != pairs[:-1]])], len(self))
        else:
            order = np.lexsort((ids, keys))
            keys, ids = keys[order], ids[order]
            new = np.concatenate([[True], (np.diff(keys) != 0) | (np.diff(ids) != 0)])[: len(keys)]
            keys, ids = keys[new], ids[new]
        begins = np.flatnonzero(np.concatenate([[True], np.diff(keys) != 0])) if len(keys) else np.zeros(0, np.int64)
        ends = np.append(begins[1:], len(keys))
        out = ids[begins].copy()
        several = np.flatnonzero(ends - begins > 1)
        if len(several):
            for at in range(0, len(several), BLOCK >> 3):
                part = several[at : at + (BLOCK >> 3)]
                base = int(begins[part[0]])
                every = ids[base : int(ends[part[-1]])].tolist()
                out[part] = [self.union(tuple(every[b:e])) for b, e in zip((begins[part] - base).tolist(), (ends[part] - base).tolist(), strict=True)]
        return keys[begins], out


def _within(a: tuple[int, int], b: tuple[int, int]) -> bool:
    """Whether the bits of a are all b's."""
    if a[0] < b[0] or a[0] + a[1].bit_length() > b[0] + b[1].bit_length():
        return False
    return (b[1] >> (a[0] - b[0]) if a[0] > b[0] else b[1]) & a[1] == a[1]


class _Boxes:
    """The largest boxes (set, set) concluded so far, NEAR of those that reach into the same ranges of values, found by their ranges."""

    def __init__(self):
        self.sets: list = []
        self.bounds = np.zeros((BOXES, 5), np.int64)  # facts, and where both sets begin and end

    def add(self, size: int, a: tuple[int, int], b: tuple[int, int]) -> bool:
        """Whether the box lies within none of the others; then it is one of them if it is large enough."""
        box = np.array([size, a[0], a[0] + a[1].bit_length(), b[0], b[0] + b[1].bit_length()])
        n, low, high, first, last = self.bounds[: len(self.sets)].T
        near = np.flatnonzero((low < box[2]) & (high > box[1]) & (first < box[4]) & (last > box[3]))
        for i in near[n[near] >= size].tolist():
            if _within(a, self.sets[i][0]) and _within(b, self.sets[i][1]):
                return False
        at = next((i for i in near[n[near] < size].tolist() if _within(self.sets[i][0], a) and _within(self.sets[i][1], b)), None)
        if at is None and len(near) < NEAR and len(self.sets) < BOXES:
            at = len(self.sets)
            self.sets.append(None)
        elif at is None:
            at = int(near[np.argmin(n[near])]) if len(near) >= NEAR else int(np.argmin(n))
            if n[at] >= size:
                return True
        self.sets[at], self.bounds[at] = (a, b), box
        return True


class _Wide:
    """Facts as keys (packed, ascending) with sets."""

    def __init__(self, keys: np.ndarray, ids: np.ndarray, width: int, pool: Sets):
        self.keys, self.ids, self.width, self.pool = keys, ids, width, pool
        self.n = int(pool.size(ids).sum())
        self._orders: dict = {}
        self._turned: _Wide | None = None

    @property
    def cols(self) -> list[np.ndarray]:
        return unpack(self.keys, self.width, self.pool.count)

    def by(self, places: tuple[int, ...]) -> tuple[np.ndarray, np.ndarray]:
        if places not in self._orders:
            cols = self.cols
            key = pack([cols[i] for i in places], self.pool.count)
            order = np.argsort(key, kind="stable")
            self._orders[places] = (key[order], order)
        return self._orders[places]

    def turned(self) -> _Wide:
        """Of two arguments: the same facts with the passenger as key. Values that lie in the same sets share a row."""
        if self._turned is None:
            used, back = np.unique(self.ids, return_inverse=True)
            order = np.argsort(back, kind="stable")
            owners = [self.pool.add(np.sort(k)) for k in np.split(self.keys[order], np.cumsum(np.bincount(back, minlength=len(used)))[:-1])] if len(used) else []
            owners, parts = np.array(owners, np.int64), []
            order = np.argsort([int(self.pool.first(i)) for i in used.tolist()], kind="stable")  # sets that lie near each other share values
            used, owners = used[order], owners[order]
            for first, last in self.pool._pieces(used):
                parts.append(self.pool.joined(self.pool.flat(used[first:last]), np.repeat(owners[first:last], self.pool.size(used[first:last]))))
            values, of = (np.concatenate([p[i] for p in parts]) if parts else np.zeros(0, np.int64) for i in (0, 1))
            self._turned = _Wide(*(self.pool.joined(values, of) if len(parts) > 1 else (values, of)), 1, self.pool)
        return self._turned


class _WideFacts(_Facts):
    def __init__(self, arity: int, pool: Sets):
        super().__init__(arity, pool.count)
        self.pool = pool
        self.everything = self._wide(np.zeros(0, np.int64), np.zeros(0, np.int64))

    def _wide(self, keys: np.ndarray, ids: np.ndarray) -> _Wide:
        return _Wide(keys, ids, self.arity - 1, self.pool)

    def _one(self, runs: list[_Wide]) -> _Wide:
        return runs[0] if len(runs) == 1 else self._wide(*self.pool.joined(np.concatenate([r.keys for r in runs]), np.concatenate([r.ids for r in runs])))

    def settle(self) -> None:  # one run: rows that grew in several waves are one set
        self.taken, self.fresh = [self._one(self.taken + self.fresh)] if self.taken or self.fresh else [], []

    def unknown(self, keys: np.ndarray, ids: np.ndarray) -> _Wide:
        had = self.everything
        at = np.searchsorted(had.keys, keys)
        old = np.zeros(len(keys), np.int64)
        if len(had.keys):
            at = np.minimum(at, len(had.keys) - 1)
            old = np.where(had.keys[at] == keys, had.ids[at], 0)
        left = self.pool.minus(ids, old) if len(keys) else ids
        return self._wide(keys[left > 0], left[left > 0])


class _Rows:
    """Partial matches: columns of numbers or (for `sets`) numbers of sets, and how many combinations each row stands for apart from its sets."""

    def __init__(self, cols: dict[Var, np.ndarray], weight: np.ndarray, sets: frozenset[Var], pool: Sets):
        self.cols, self.weight, self.sets, self.pool = cols, weight, sets, pool

    def __len__(self) -> int:
        return len(self.weight)

    def total(self) -> int:
        all_ = self.weight.copy()
        for v in self.sets:
            all_ *= self.pool.size(self.cols[v])
        return int(all_.sum())

    def at(self, where: np.ndarray) -> _Rows:
        return _Rows({v: c[where] for v, c in self.cols.items()}, self.weight[where], self.sets, self.pool)

    def only(self, later) -> _Rows:
        """Without columns that nothing later uses; rows that are equal then become one."""
        kept, weight = [v for v in self.cols if v in later], self.weight
        for v in self.sets - set(kept):
            weight = weight * self.pool.size(self.cols[v])
        if not kept:
            return _Rows({}, np.array([weight.sum()]) if len(weight) else weight, frozenset(), self.pool)
        base = max(self.pool.count, len(self.pool))
        if len(weight) > 1 and base ** len(kept) < 1 << 62:
            keys, back = np.unique(pack([self.cols[v] for v in kept], base), return_inverse=True)
            summed = np.zeros(len(keys), np.int64)
            np.add.at(summed, back, weight)
            return _Rows(dict(zip(kept, unpack(keys, len(kept), base), strict=True)), summed, self.sets & set(kept), self.pool)
        return _Rows({v: self.cols[v] for v in kept}, weight, self.sets & set(kept), self.pool)

    def opened(self, v: Var) -> _Rows:
        """The members of v's sets one by one."""
        sizes = self.pool.size(self.cols[v])
        if sizes.sum() > MOST_HELD:
            raise TooLarge
        left = np.repeat(np.arange(len(self)), sizes)
        out = self.at(left)
        out.cols[v], out.sets = self.pool.flat(self.cols[v]), self.sets - {v}
        return out

    def parts(self, v: Var):
        """Rows in pieces whose sets of v have bounded size together."""
        ends, at = np.cumsum(self.pool.size(self.cols[v])), 0
        while at < len(self):
            stop = max(at + 1, int(np.searchsorted(ends, (ends[at - 1] if at else 0) + 4 * BLOCK, "right")))
            yield self.at(np.arange(at, stop))
            at = stop


def joined_rows(parts: list[_Rows], pool: Sets) -> _Rows | None:
    parts = [p for p in parts if len(p)]
    if not parts:
        return None
    return _Rows({v: np.concatenate([p.cols[v] for p in parts]) for v in parts[0].cols}, np.concatenate([p.weight for p in parts]), parts[0].sets, pool)


def _looked_up(program: Program, pred: str, place: int) -> int:
    """How many hypotheses share that argument with another hypothesis of their rule."""
    return sum(any(a.args[place] in b.vars for b in r.body if b is not a) for r in program.rules for a in r.body if a.pred == pred)


def passengers(program: Program, everything: bool) -> dict[str, int]:
    """Predicate: the place of its passenger. Demands of two arguments or more and what carries their passengers on with more than two; with `everything` all derived predicates of two or more.

    Of several passengers that a rule carries on, the one that later joins look up least: the sets then pass through those joins whole, and the key is what they look up."""
    arity = program.arity
    able = {p for p in program.derived if arity[p] >= 2 and (everything or p in program.demand or arity[p] > 2)}
    out = {p: arity[p] - 1 for p in able if p in program.demand or (everything and any(not any(a.pred in program.derived - program.demand for a in r.body) for r in program.rules if r.head.pred == p))}
    moved = True
    while moved:
        moved = False
        for rule in program.rules:
            head = rule.head
            if head.pred in able and head.pred not in out:
                places = [head.args.index(a.args[out[a.pred]]) for a in rule.body if a.pred in out and a.args[out[a.pred]] in head.args]
                if places:
                    out[head.pred], moved = min(places, key=lambda i, p=head.pred: _looked_up(program, p, i)), True
    return out | ({p: arity[p] - 1 for p in able - set(out)} if everything else {})


class SharedRows(TaskEvaluation):
    """TaskEvaluation whose `places` (predicate: place of its passenger) are kept as shared rows."""

    def __init__(self, program: Program, base: dict[str, list[np.ndarray]], code: dict, order: str, strategy: str, places: dict[str, int], counted: bool = True):
        super().__init__(program, base, code, order, strategy)
        self.pool, self.places, self.steps, self.most_steps = Sets(self.count), places, 0, MOST_STEPS
        self.late = frozenset() if counted else frozenset(places) & program.demand
        self.boxes: dict[str, _Boxes] = {}
        self.swept = 0
        for p in places:
            self.relations[p] = _WideFacts(program.arity[p], self.pool)
        for atom in program.atoms():  # constants and repeated variables in kept-together predicates have no way here
            if atom.pred in places and (len(set(atom.args)) < len(atom.args) or any(not isinstance(a, Var) for a in atom.args)) and atom not in program.facts:
                raise TooLarge
        if any(n.pred in places for r in program.rules for n in r.negated):
            raise TooLarge

    def _held(self) -> int:  # sets have a bound of their own
        return sum(r.rows for p, r in self.relations.items() if p not in self.places)

    def _work(self, rows: int) -> None:
        self.steps += rows
        if self.steps > self.most_steps:
            raise TooLarge

    def _begin(self, atom: Atom, version: str, needed) -> _Rows | None:
        parts = []
        for run in self._runs(atom.pred, version):
            if atom.pred in self.places:
                place = self.places[atom.pred]
                names = [v for i, v in enumerate(atom.args) if i != place]
                rows = _Rows(dict(zip(names, run.cols, strict=True)) | {atom.args[place]: run.ids}, np.ones(len(run.keys), np.int64), frozenset({atom.args[place]}), self.pool)
            else:
                run = run.view(atom, self.code)
                rows = _Rows({v: run.cols[atom.args.index(v)] for v in atom.vars if v in needed}, np.ones(run.n, np.int64), frozenset(), self.pool)
            rows = rows.only(needed)
            if not rows.cols and len(rows):  # only whether there is a fact counts
                return _Rows({}, np.ones(1, np.int64), frozenset(), self.pool)
            parts.append(rows)
        return joined_rows(parts, self.pool)

    def _look(self, rows: _Rows, atom: Atom, on, version: str, needed, later) -> _Rows | None:
        if len(atom.args) == 1 and atom.args[0] in rows.sets:
            return self._sift(rows, atom, version, later)
        wide = atom.pred in self.places
        place = self.places[atom.pred] if wide else -1
        rider = atom.args[place] if wide else None
        keyed = [v for v in on if v != rider]
        turned = wide and not keyed
        if turned and list(rows.cols) == [rider] and rider not in rows.sets and (rows.weight == 1).all() and len(np.unique(rows.cols[rider])) == len(rows):
            return self._cut(rows.cols[rider], atom, rider, version, later)
        if turned:
            if len(atom.args) != 2:
                raise TooLarge
            rider, keyed = atom.args[1 - place], [atom.args[place]]
        for v in keyed:  # a plain relation can check members of a set once another argument is found
            if v in rows.sets and (wide or len(keyed) == 1 or all(k in rows.sets for k in keyed)):
                rows = rows.opened(v)
        plain = [v for v in keyed if v not in rows.sets]
        check = [v for v in keyed if v in rows.sets]
        names = ([rider_key for rider_key in keyed] if turned else [v for i, v in enumerate(atom.args) if i != place]) if wide else list(atom.args)
        fresh = [v for v in dict.fromkeys(v for v in names if isinstance(v, Var)) if v in needed and v not in on]
        out = []
        for run in self._runs(atom.pred, version):
            if wide:
                run = run.turned() if turned else run
                keys, order = run.by(tuple(names.index(v) for v in plain))
                cols = run.cols
            else:
                run = run.view(atom, self.code)
                keys, order = run.sorted_by(tuple(names.index(v) for v in plain))
                cols = run.cols
            probe = pack([rows.cols[v] for v in plain], self.count)
            low = np.searchsorted(keys, probe, "left")
            counts = np.searchsorted(keys, probe, "right") - low
            ends, at = np.cumsum(counts), 0
            self._work(int(counts.sum()))
            while at < len(rows):
                stop = max(at + 1, int(np.searchsorted(ends, (ends[at - 1] if at else 0) + BLOCK, "right")))
                part = counts[at:stop]
                left = np.repeat(np.arange(at, stop), part)
                right = order[np.repeat(low[at:stop], part) + np.arange(len(left)) - np.repeat(np.cumsum(part) - part, part)]
                at = stop
                if not len(left):
                    continue
                got = rows.at(left)
                for v in check:
                    value = cols[names.index(v)][right]
                    keep = self.pool.has(got.cols[v], value)
                    got, right = got.at(keep), right[keep]
                    got.cols[v], got.sets = value[keep], got.sets - {v}
                if wide and rider in on:
                    ids = run.ids[right]
                    if rider in got.sets:
                        ids = self.pool.both(got.cols[rider], ids) if len(ids) else ids
                        keep = ids > 0
                        got, right = got.at(keep), right[keep]
                        got.cols[rider] = ids[keep]
                    else:
                        keep = self.pool.has(ids, got.cols[rider])
                        got, right = got.at(keep), right[keep]
                for v in fresh:
                    got.cols[v] = cols[names.index(v)][right]
                if wide and rider not in on:
                    got.cols[rider], got.sets = run.ids[right], got.sets | {rider}
                self.joined += got.total()
                out.append(got.only(later))
        found = joined_rows(out, self.pool)
        return found.only(later) if found else None

    def _sift(self, rows: _Rows, atom: Atom, version: str, later) -> _Rows | None:
        """Sets cut to the members that a relation of one argument holds."""
        v, runs = atom.args[0], self._runs(atom.pred, version)
        if not runs:
            return None
        self._work(len(rows))
        ids = self.pool.inside(rows.cols[v], self._mask(np.concatenate([run.cols[0] for run in runs])))
        got = rows.at(ids > 0)
        got.cols[v] = ids[ids > 0]
        self.joined += got.total()
        return got.only(later) if len(got) else None

    def _mask(self, values: np.ndarray) -> np.ndarray:
        mask = np.zeros(self.count, bool)
        mask[values] = True
        return mask

    def _cut(self, values: np.ndarray, atom: Atom, v: Var, version: str, later) -> _Rows | None:
        """Matches of a kept-together hypothesis whose passenger v is one of the values: its sets are cut to them, not turned."""
        out, mask = [], self._mask(values)
        names = [a for a in atom.args if a != v]
        for run in self._runs(atom.pred, version):
            self._work(len(run.keys))
            ids = self.pool.inside(run.ids, mask)
            got = _Rows(dict(zip(names, run.cols, strict=True)) | {v: ids}, np.ones(len(ids), np.int64), frozenset({v}), self.pool).at(ids > 0)
            self.joined += got.total()
            out.append(got.only(later))
        found = joined_rows(out, self.pool)
        return found.only(later) if found else None

    def _alone(self, rows: _Rows, kept) -> _Rows:
        """The distinct combinations of the kept variables, disjoint and of weight one."""
        rows = rows.only(kept)
        rows.weight = np.ones(len(rows), np.int64)
        while len(rows.sets) > 1:
            rows = rows.opened(min(rows.sets, key=lambda v: int(self.pool.size(rows.cols[v]).sum())))
        if rows.sets:
            (v,) = rows.sets
            names = [x for x in rows.cols if x != v]
            key = pack([rows.cols[x] for x in names], self.count) if names else np.zeros(len(rows), np.int64)
            keys, ids = self.pool.joined(key, rows.cols[v])
            return _Rows((dict(zip(names, unpack(keys, len(names), self.count), strict=True)) if names else {}) | {v: ids}, np.ones(len(keys), np.int64), rows.sets, self.pool)
        return rows.only(kept) if len(rows) < 2 else self._ones(rows.only(kept))

    @staticmethod
    def _ones(rows: _Rows) -> _Rows:
        rows.weight = np.ones(len(rows), np.int64)
        return rows

    def _product_rows(self, rule: Rule, left: _Rows | None, step, version: str, needed, early: list[Atom], label: str) -> _Rows | None:
        self.products += 1
        right = self._begin(rule.body[step.place], version, needed) if left is not None else None
        if right is None:
            return None
        left = self._alone(left, step.later)
        right = self._alone(right, set(rule.body[step.place].vars) & needed)
        self.joined += left.total() * right.total()
        later = step.later
        if early:  # the last step: matches are counted before what holds for one side alone is negated there
            self.firings[label] = self.firings.get(label, 0) + left.total() * right.total()
            later = set(rule.head.vars) | {v for a in rule.negated if a not in early for v in a.vars}
            left = self._negated(left, early, set(later))
            if not len(left):
                return None
            left = self._alone(left, later)
        rider = rule.head.args[self.places[rule.head.pred]] if rule.head.pred in self.places else None
        sides = []
        for side in (left, right):
            if list(side.cols) == [rider] and not side.sets:
                side = _Rows({rider: np.array([self.pool.add(np.sort(side.cols[rider]))])}, np.ones(1, np.int64), frozenset({rider}), self.pool)
            sides.append(side)
        left, right = sides
        if len(left) * len(right) > MOST_HELD:
            raise TooLarge
        a, b = np.repeat(np.arange(len(left)), len(right)), np.tile(np.arange(len(right)), len(left))
        return _Rows({v: c[a] for v, c in left.cols.items()} | {v: c[b] for v, c in right.cols.items()}, np.ones(len(a), np.int64), left.sets | right.sets, self.pool).only(later)

    def _heads(self, rule: Rule, start: int, versions) -> list:
        needed, steps = join_steps(rule, start, self.late)
        label = rule.origin or repr(rule)
        rows, negated, counted = self._begin(rule.body[start], versions[start], needed), list(rule.negated), False
        for step in steps:
            if not step.on:
                early = [a for a in negated if a.vars and set(a.vars) <= set(rows.cols)] if rows is not None and step is steps[-1] else []
                negated = [a for a in negated if a not in early]
                rows = self._product_rows(rule, rows, step, versions[step.place], needed, early, label)
                counted = bool(early)
            elif rows is not None:
                rows = self._look(rows, rule.body[step.place], step.on, versions[step.place], needed, step.later)
        if rows is None or not len(rows):
            return []
        if not counted:
            self.firings[label] = self.firings.get(label, 0) + rows.total()
        rows = self._negated(rows, negated, set(rule.head.vars))
        return self._conclude(rule.head, rows.only(set(rule.head.vars))) if len(rows) else []

    def _negated(self, rows: _Rows, negated: list[Atom], kept: set[Var]) -> _Rows:
        """What the negations leave of the rows, with the variables of `kept` at least."""
        for n, atom in enumerate(negated):
            loose = sorted((v for v in atom.vars if v in rows.sets), key=lambda v: int(self.pool.size(rows.cols[v]).sum()))
            others = [i for i, a in enumerate(atom.args) if loose and a != loose[-1]]
            if len(others) < len(atom.args) - 1:  # it occurs twice
                others = []
            for v in loose[: -1 if others else None]:
                rows = rows.opened(v)
            runs = [self.base[atom.pred]] if atom.pred in self.base else self.relations[atom.pred].known()
            value = lambda a, rows=rows: rows.cols[a] if isinstance(a, Var) else np.full(len(rows), self.code[a], np.int64)
            if loose and others:
                rows = self._less(rows, loose[-1], runs, others, pack([value(atom.args[i]) for i in others], self.count), kept | {v for a in negated[n + 1 :] for v in a.vars})
                continue
            keys = pack([value(a) for a in atom.args], self.count)
            keep = np.ones(len(rows), bool)
            for run in runs:
                keep &= ~run.holds(keys)
            rows = rows.at(keep)
        return rows

    def _less(self, rows: _Rows, v: Var, runs: list[_Run], others: list[int], probe: np.ndarray, later: set[Var]) -> _Rows:
        """Rows whose sets of v lose what the runs hold for their other arguments; where nothing later uses v, only whether members are left counts."""
        at, values = [np.zeros(0, np.int64)], [np.zeros(0, np.int64)]
        for run in runs:
            place = next(i for i in range(len(run.cols)) if i not in others)
            keys, order = run.sorted_by(tuple(others))
            low = np.searchsorted(keys, probe, "left")
            counts = np.searchsorted(keys, probe, "right") - low
            self._work(int(counts.sum()))
            left = np.repeat(np.arange(len(rows)), counts)
            found = run.cols[place][order[np.repeat(low, counts) + np.arange(len(left)) - np.repeat(np.cumsum(counts) - counts, counts)]]
            hit = self.pool.has(rows.cols[v][left], found)
            at.append(left[hit])
            values.append(found[hit])
        at, values = np.concatenate(at), np.concatenate(values)
        if v not in later:
            out = rows.at(np.bincount(at, minlength=len(rows)) < self.pool.size(rows.cols[v]))
            del out.cols[v]
            out.sets -= {v}
            return out
        ids = rows.cols[v].copy()
        where, lost = self.pool.of_groups(at, values)
        ids[where] = self.pool.minus(ids[where], lost) if len(where) else ids[where]
        rows = rows.at(np.arange(len(rows)))
        rows.cols[v] = ids
        return rows.at(ids > 0)

    def _outside(self, pred: str, firsts: np.ndarray, seconds: np.ndarray) -> np.ndarray:
        """Which boxes don't lie within one that was concluded before: dense results conclude parts of the same few boxes again and again."""
        new = np.ones(len(firsts), bool)
        if self._blockers(pred):
            return new
        known = self.boxes.setdefault(pred, _Boxes())
        sizes = self.pool.size(firsts) * self.pool.size(seconds)
        for i in np.flatnonzero(sizes >= BOX)[np.argsort(-sizes[sizes >= BOX], kind="stable")].tolist():
            new[i] = known.add(int(sizes[i]), self.pool.bits(int(firsts[i])), self.pool.bits(int(seconds[i])))
        return new

    def _conclude(self, head: Atom, rows: _Rows) -> list:
        place = self.places.get(head.pred)
        rider = None if place is None else head.args[place]
        loose = [v for v in head.vars if v in rows.sets and v != rider]
        if len(loose) == 1 and rider in rows.sets and len(rows.cols) == 2:  # boxes: one for each first set, then one for each second
            firsts, seconds = self.pool.joined(rows.cols[loose[0]], rows.cols[rider])
            seconds, firsts = self.pool.joined(seconds, firsts)
            new = self._outside(head.pred, firsts, seconds)
            firsts, seconds = firsts[new], seconds[new]
            rows = _Rows({loose[0]: firsts, rider: seconds}, np.ones(len(firsts), np.int64), rows.sets, self.pool)
        out = []
        for part in rows.parts(loose[0]) if loose else [rows]:
            for v in loose:
                part = part.opened(v)
                self._work(len(part))
            value = lambda a, part=part: part.cols[a] if isinstance(a, Var) else np.full(len(part), self.code[a], np.int64)
            if place is None:
                out.append(np.unique(pack([value(a) for a in head.args], self.count)))
                continue
            key = pack([value(a) for i, a in enumerate(head.args) if i != place], self.count)
            out.append(self.pool.joined(key, part.cols[rider]) if rider in part.sets else self.pool.of_groups(key, value(rider)))
        return out

    def _store(self, found: dict[str, list], wave: int) -> None:
        narrow = {p: v for p, v in found.items() if p not in self.places}
        first = {p: len(r.waiting) for p, r in self.relations.items()}
        super()._store(narrow, wave)
        fresh = {p: self.relations[p].waiting[-1][1] for p in narrow if len(self.relations[p].waiting) > first[p]}
        for p in sorted(set(found) - set(narrow), key=lambda p: (self.relations[p].arity, p)):
            facts, pieces = self.relations[p], []
            for piece in found[p]:
                if isinstance(piece, np.ndarray):  # given facts
                    cols = unpack(piece, facts.arity, self.count)
                    piece = self.pool.of_groups(pack([c for i, c in enumerate(cols) if i != self.places[p]], self.count), cols[self.places[p]])
                pieces.append(piece)
            if not pieces:
                continue
            new = facts.unknown(*self.pool.joined(np.concatenate([k for k, _ in pieces]), np.concatenate([i for _, i in pieces])))
            for g, where in self._blockers(p):
                if g in fresh and g != p and len(new.keys):
                    if any(isinstance(x, tuple) and x[0] == self.places[p] for x in where):
                        raise TooLarge
                    cols = new.cols
                    at = lambda x, cols=cols: cols[x[0] - (x[0] > self.places[p])] if isinstance(x, tuple) else np.full(len(cols[0]), self.code[x], np.int64)  # noqa: E731, B023
                    keep = ~fresh[g].holds(pack([at(x) for x in where], self.count))
                    new = facts._wide(new.keys[keep], new.ids[keep])
            if new.n:
                facts.waiting.append((wave, new))
                facts.rows += new.n
                facts.everything = facts._one([facts.everything, new])
        self.pool.forget()
        if self.pool.total > max(MOST_MEMBERS // SWEEP, 2 * self.swept):  # sets that grew into others are in no relation any more
            runs = [r for p in self.places for r in (self.relations[p].everything, *self.relations[p].known())]
            for r in runs:
                r._turned = None
            self.pool.sweep(np.concatenate([r.ids for r in runs]))
            self.swept = self.pool.total
