"""All rounds of a small loop inside one task.

While everything a loop reads and derives is a few million rows, a round's job costs more than its joins. The loop's
relations then travel to one task as tagged rows, values become dense numbers, and rules are applied to deltas by sorted
indexes. Rows of inputs are counted before, derived rows while they come: beyond the limit the task says so, and the
engine goes on with distributed rounds from where it was.
"""

from __future__ import annotations

from collections.abc import Callable, Iterator
from dataclasses import dataclass, field

import numpy as np
import pyarrow as pa
from pyspark.sql import DataFrame
from pyspark.sql import functions as F

from ..lang.ast import Atom, Const, Program, Relation, Rule, Var

#: Marks of rows that are no tuples: rounds and applications, rows of a head, too many rows.
COSTS, COUNT, OVERFLOW = -1, -2, -3
#: Bindings that one step expands to at once.
STEP = 4_000_000
#: Rows that one step derives from which they are met as a set at once.
MANY = 100_000
#: Starts of the names of helper relations, and of the bits of a variable that stands for several values.
HELPER, BITS = "met first ", "bits "


@dataclass
class _Table:
    """Columns of dense numbers, and indexes made when first asked for. With bits the last column has blocks of 64 places
    of values, and a row stands for those whose bits are set."""

    columns: list[np.ndarray]
    sizes: list[int]
    indexes: dict[tuple[int, ...], tuple[np.ndarray, np.ndarray]] = field(default_factory=dict)
    bits: np.ndarray | None = None

    @property
    def rows(self) -> int:
        return len(self.columns[0])

    def pack(self, at: tuple[int, ...], values: list[np.ndarray]) -> np.ndarray:
        """One number for each combination of values in the columns `at`."""
        out = np.zeros(len(values[0]), dtype=np.int64)
        for k, v in zip(at, values, strict=True):
            out = out * self.sizes[k] + v
        return out

    def index(self, at: tuple[int, ...]) -> tuple[np.ndarray, np.ndarray]:
        if at not in self.indexes:
            keys = self.pack(at, [self.columns[k] for k in at])
            order = np.argsort(keys, kind="stable")
            self.indexes[at] = keys[order], order
        return self.indexes[at]

    @property
    def arrays(self) -> list[np.ndarray]:
        return self.columns if self.bits is None else [*self.columns, self.bits]

    def grown(self, more: list[np.ndarray], bits: np.ndarray | None = None) -> _Table:
        """With more rows; new keys are merged into the indexes that there are, which are not sorted again."""
        out = _Table([np.concatenate([a, b]) for a, b in zip(self.columns, more, strict=True)], self.sizes, bits=None if bits is None else np.concatenate([self.bits, bits]))
        for at, (keys, order) in self.indexes.items():
            new = self.pack(at, [more[k] for k in at])
            by = np.argsort(new, kind="stable")
            places = np.searchsorted(keys, new[by], "right")
            out.indexes[at] = np.insert(keys, places, new[by]), np.insert(order, places, by + self.rows)
        return out


class _Loop:
    """Semi-naive rounds over tables of dense numbers. decode turns numbers of a domain back into values."""

    def __init__(self, program: Program, rules: list[Rule], heads: set[str], tables: dict[str, _Table], numbers: Callable[[str, object], int], decode: dict[str, np.ndarray], limit: int):
        self.program, self.rules, self.heads, self.total = program, rules, heads, tables
        self.numbers, self.decode, self.limit = numbers, decode, limit
        self.packed = _packed(program, rules, heads)
        #: Places of the values that are kept as bits, by domain, and the values in order of their places.
        self.place = {d: np.arange(len(decode[d])) for d in {self.kept(h) for h in self.packed}}
        self.at_place = dict(self.place)
        self.start = {h: tables[h] for h in self.packed}
        for h in self.packed:
            self.total[h] = self.as_bits(h, tables[h].columns)
        self.ordered = 0
        self.old = {h: _Table([c[:0] for c in tables[h].columns], tables[h].sizes, bits=tables[h].bits) for h in heads}
        self.delta = {h: tables[h] for h in heads}
        self.rounds = self.applications = 0

    def kept(self, head: str) -> str:
        """The domain of a head's last column."""
        return self.program.relations[head].attributes[-1][1]

    def as_bits(self, head: str, columns: list[np.ndarray]) -> _Table:
        """Plain rows, each once or more, as rows with bits."""
        places = self.place[self.kept(head)]
        sizes = [max(1, len(self.decode[d])) for _, d in self.program.relations[head].attributes]
        at = places[columns[-1]]
        out = _Table([*columns[:-1], at >> 6], [*sizes[:-1], sizes[-1] // 64 + 1])
        return self.joined(out, np.uint64(1) << (at & 63).astype(np.uint64))

    def joined(self, table: _Table, bits: np.ndarray) -> _Table:
        """One row for each key and block, with the bits of all."""
        keys = table.pack(tuple(range(len(table.columns))), table.columns)
        order = np.argsort(keys)
        keys = keys[order]
        first = np.flatnonzero(np.r_[True, keys[1:] != keys[:-1]]) if len(keys) else np.zeros(0, dtype=np.int64)
        bits = np.bitwise_or.reduceat(bits[order], first) if len(keys) else bits
        return _Table([c[order[first]] for c in table.columns], table.sizes, bits=bits)

    def plain(self, head: str, table: _Table, lo: int = 0, hi: int | None = None) -> list[np.ndarray]:
        """The rows lo to hi - 1 of a table with bits, a row for each value."""
        of, values = self.values(self.kept(head), table.columns[-1][lo:hi], table.bits[lo:hi])
        return [*[c[lo:hi][of] for c in table.columns[:-1]], values]

    def values(self, domain: str, blocks: np.ndarray, bits: np.ndarray) -> tuple[np.ndarray, np.ndarray]:
        """The row and the value of each bit that is set."""
        rows, places = [], []
        for lo in range(0, len(bits), STEP // 8):
            set_ = np.flatnonzero(np.unpackbits(bits[lo : lo + STEP // 8].astype("<u8").view(np.uint8), bitorder="little"))
            rows.append((set_ >> 6) + lo)
            places.append(blocks[rows[-1]] * 64 + (set_ & 63))
        if not rows:
            return np.zeros(0, dtype=np.int64), np.zeros(0, dtype=np.int64)
        return np.concatenate(rows), self.at_place[domain][np.concatenate(places)]

    def arrange(self) -> None:
        """Values that come with the same keys get places side by side, so that few blocks hold them: sorted by the least
        hashes of the keys that they come with."""
        rows = {h: self.plain(h, self.total[h]) for h in self.packed}
        deltas = {h: self.plain(h, self.delta[h]) for h in self.packed}
        for domain in self.place:
            least = [np.full(len(self.decode[domain]), np.iinfo(np.int64).max) for _ in range(3)]
            for h, columns in rows.items():
                if self.kept(h) == domain:
                    keys = self.total[h].pack(tuple(range(len(columns) - 1)), columns[:-1]).astype(np.uint64)
                    for k, odd in enumerate((0x9E3779B97F4A7C15, 0xC2B2AE3D27D4EB4F, 0x165667B19E3779F9)):
                        x = keys * np.uint64(odd)
                        x = (x ^ (x >> np.uint64(29))) * np.uint64(0xBF58476D1CE4E5B9)
                        np.minimum.at(least[k], columns[-1], (x >> np.uint64(2)).astype(np.int64))
            self.at_place[domain] = np.lexsort(least[::-1])
            self.place[domain] = np.empty_like(self.at_place[domain])
            self.place[domain][self.at_place[domain]] = np.arange(len(self.at_place[domain]))
        for h in self.packed:
            self.total[h] = self.old[h] = self.as_bits(h, rows[h])
            self.delta[h] = self.as_bits(h, deltas[h])
        self.ordered = sum(self.total[h].rows for h in self.packed)

    def columns(self, atom: Atom) -> dict[str, int]:
        return {a: i for i, a in enumerate(self.program.relations[atom.relation].columns)}

    def run(self) -> bool:
        """False if there were more rows than the limit."""
        while any(d.rows for d in self.delta.values()):
            self.rounds += 1
            found: dict[str, list[list[np.ndarray]]] = {h: [] for h in self.heads}
            for rule in self.rules:
                inside = [i for i, a in enumerate(rule.atoms) if not a.negated and a.relation in self.heads]
                for i in inside:
                    if self.delta[rule.atoms[i].relation].rows:
                        self.applications += 1
                        found[rule.head.relation] += self.apply(rule, i, inside)
            self.old = {h: self.total[h] for h in self.heads}
            for h in self.heads:
                new = self.fresh(h, found[h])
                self.delta[h] = new
                if new.rows:
                    self.add(h, new)
                    if sum(self.total[x].rows for x in self.heads if not x.startswith(HELPER)) > self.limit:
                        return False
            held = sum(self.total[h].rows for h in self.packed)
            if held > max(MANY, 2 * self.ordered):
                self.arrange()
        return True

    def add(self, head: str, new: _Table) -> None:
        total = self.total[head]
        if new.bits is None:
            self.total[head] = total.grown(new.columns)
            return
        every = tuple(range(len(total.columns)))
        known, order = total.index(every)
        keys = total.pack(every, new.columns)
        there = np.zeros(len(keys), dtype=bool)
        if len(known):
            at = np.minimum(np.searchsorted(known, keys), len(known) - 1)
            there = known[at] == keys
            total.bits[order[at[there]]] |= new.bits[there]
        if not there.all():
            self.total[head] = total.grown([c[~there] for c in new.columns], new.bits[~there])

    def results(self, heads: list[str], before: dict[str, int]) -> Iterator[tuple[str, list[np.ndarray]]]:
        """What the loop has added to its heads, piece by piece."""
        for h in heads:
            total = self.total[h]
            if total.bits is None:
                yield h, [c[before[h] :] for c in total.columns]
                continue
            start = self.as_bits(h, self.start[h].columns)
            every = tuple(range(len(total.columns)))
            known, order = total.index(every)
            bits = total.bits.copy()
            bits[order[np.searchsorted(known, total.pack(every, start.columns))]] &= ~start.bits
            added = _Table(total.columns, total.sizes, bits=bits)
            for lo in range(0, total.rows, 200_000):
                yield h, self.plain(h, added, lo, lo + 200_000)

    def fresh(self, head: str, found: list[list[np.ndarray]]) -> _Table:
        total = self.total[head]
        if not found:
            return _Table([c[:0] for c in total.columns], total.sizes, bits=None if total.bits is None else total.bits[:0])
        if total.bits is not None:
            *columns, bits = [np.concatenate(c) for c in zip(*found, strict=True)]
            new = self.joined(_Table(columns, total.sizes), bits)
            every = tuple(range(len(columns)))
            known, order = total.index(every)
            if len(known):
                keys = total.pack(every, new.columns)
                at = np.minimum(np.searchsorted(known, keys), len(known) - 1)
                new.bits &= ~np.where(known[at] == keys, total.bits[order[at]], np.uint64(0))
                kept = new.bits != 0
                new = _Table([c[kept] for c in new.columns], total.sizes, bits=new.bits[kept])
            return new
        columns = [np.concatenate(c) for c in zip(*found, strict=True)]
        every = tuple(range(len(columns)))
        keys, first = np.unique(total.pack(every, columns), return_index=True)
        known = total.index(every)[0]
        if len(known):
            at = np.minimum(np.searchsorted(known, keys), len(known) - 1)
            first = first[known[at] != keys]
        return _Table([c[first] for c in columns], total.sizes)

    def apply(self, rule: Rule, delta: int, inside: list[int]) -> list[list[np.ndarray]]:
        """The rule with subgoal `delta` on new rows, those before it on all, those after it on old ones."""
        table = lambda i: self.delta[rule.atoms[i].relation] if i == delta else self.old[rule.atoms[i].relation] if i in inside and i > delta else self.total[rule.atoms[i].relation]
        goals = [i for i, a in enumerate(rule.atoms) if not a.negated]
        first = table(delta)
        return self.follow(rule, [i for i in goals if i != delta], table, *self.bind(rule.atoms[delta], first, {}, np.arange(first.rows), first.rows))

    def bind(self, atom: Atom, table: _Table, bound: dict[str, np.ndarray], rows: np.ndarray, n: int) -> tuple[dict[str, np.ndarray], int]:
        """Bindings extended by the atom's values at these rows; what does not agree goes."""
        out, good = dict(bound), np.ones(n, dtype=bool)
        at = self.columns(atom)
        domains = dict(self.program.relations[atom.relation].attributes)
        for a, t in atom.args:
            value = table.columns[at[a]][rows]
            if table.bits is not None and at[a] == len(table.columns) - 1:
                if t.name in out:
                    places = self.place[domains[a]][out[t.name]]
                    good &= (value == places >> 6) & (table.bits[rows] >> (places & 63).astype(np.uint64) & np.uint64(1) > 0)
                else:
                    out[t.name], out[BITS + t.name] = value, table.bits[rows]
            elif isinstance(t, Const):
                good &= value == self.numbers(domains[a], t.value)
            elif isinstance(t, Var):
                if t.name in out:
                    good &= value == out[t.name]
                else:
                    out[t.name] = value
        if not good.all():
            out = {v: x[good] for v, x in out.items()}
        return out, int(good.sum())

    def spread(self, rule: Rule, bound: dict[str, np.ndarray], n: int, names: set[str]) -> tuple[dict[str, np.ndarray], int]:
        """Bindings with a row for each value of these variables."""
        for name in sorted(names):
            domain = next(d for x in rule.atoms for a, d in self.program.relations[x.relation].attributes if dict(x.args).get(a) == Var(name))
            of, values = self.values(domain, bound[name], bound[BITS + name])
            bound = {v: x[of] for v, x in bound.items() if v != BITS + name} | {name: values}
            n = len(of)
        return bound, n

    def follow(self, rule: Rule, left: list[int], table: Callable[[int], _Table], bound: dict[str, np.ndarray], n: int) -> list[list[np.ndarray]]:
        if not n:
            return []
        if not left:
            return self.finish(rule, bound, n)
        several = {v for v in bound if BITS + v in bound}
        free = [i for i in left if not rule.atoms[i].variables & several]
        met = {v for i in free for v in rule.atoms[i].variables & bound.keys()}
        if not met and any(rule.atoms[i].variables & several for i in left):
            return self.follow(rule, left, table, *self.spread(rule, bound, n, several))
        options = []
        for i in free:
            atom, t = rule.atoms[i], table(i)
            at = self.columns(atom)
            keys = tuple(sorted({at[a] for a, x in atom.args if isinstance(x, Const) or isinstance(x, Var) and x.name in bound}))
            if keys or not atom.variables:
                spread = t.rows / max(1, len(np.unique(t.index(keys)[0][:: max(1, t.rows // 2000)]))) if keys and t.rows else t.rows
                options.append((spread if keys else 0, i, keys))
        least, i, keys = min(options)
        if least > 2 and any(rule.atoms[i].variables & several for i in left):
            return self.follow(rule, left, table, *self.spread(rule, bound, n, several))
        atom, t = rule.atoms[i], table(i)
        rest = [k for k in left if k != i]
        if not keys:
            return self.follow(rule, rest, table, bound, n) if t.rows else []
        terms = {self.columns(atom)[a]: (a, x) for a, x in atom.args if self.columns(atom)[a] in keys and (isinstance(x, Const) or x.name in bound)}
        domains = dict(self.program.relations[atom.relation].attributes)
        values = [np.full(n, self.numbers(domains[terms[k][0]], terms[k][1].value)) if isinstance(terms[k][1], Const) else bound[terms[k][1].name] for k in keys]
        if t.bits is not None and keys[-1] == len(t.columns) - 1:
            values[-1] = self.place[self.kept(atom.relation)][values[-1]] >> 6
        ordered, order = t.index(keys)
        probe = t.pack(keys, values)
        lo, hi = np.searchsorted(ordered, probe, "left"), np.searchsorted(ordered, probe, "right")
        if any((v < 0).any() for v in values):  # a constant that no row has
            hi = lo
        times = hi - lo
        out = []
        ends = np.cumsum(times)
        start = 0
        while start < n:
            stop = max(start + 1, int(np.searchsorted(ends, (ends[start - 1] if start else 0) + STEP, "right")))
            part = times[start:stop]
            took = int(part.sum())
            if took:
                of = np.repeat(np.arange(start, stop), part)
                rows = order[np.repeat(lo[start:stop] - (np.cumsum(part) - part), part) + np.arange(took)]
                out += self.follow(rule, rest, table, *self.bind(atom, t, {v: x[of] for v, x in bound.items()}, rows, took))
                if len(out) > 1 and sum(len(c[0]) for c in out) > STEP:
                    out = [self.fresh(rule.head.relation, out).arrays]
            start = stop
        return out

    def finish(self, rule: Rule, bound: dict[str, np.ndarray], n: int) -> list[list[np.ndarray]]:
        last = self.program.relations[rule.head.relation].columns[-1]
        carried = dict(rule.head.args)[last].name if _carrier(self.program, rule, self.packed) is not None else None
        bound, n = self.spread(rule, bound, n, {v for v in bound if BITS + v in bound and (v != carried or rule.compares)})
        domains: dict[str, str] = {}
        for a in rule.atoms:
            own = dict(self.program.relations[a.relation].attributes)
            domains |= {t.name: own[x] for x, t in a.args if isinstance(t, Var)}
        good = np.ones(n, dtype=bool)
        for c in rule.compares:
            x, y = (self.decode[domains[s.name]][bound[s.name]] if isinstance(s, Var) else s.value for s in (c.left, c.right))
            good &= {"=": np.equal, "!=": np.not_equal, "<": np.less, ">": np.greater, "<=": np.less_equal, ">=": np.greater_equal}[c.op](x, y).astype(bool)
        for a in rule.atoms:
            if a.negated:
                at, t = self.columns(a), self.total[a.relation]
                own = dict(self.program.relations[a.relation].attributes)
                terms = sorted((at[x], x, s) for x, s in a.args if isinstance(s, Const) or s.name in bound)
                keys = tuple(k for k, _, _ in terms)
                values = [np.full(n, self.numbers(own[x], s.value)) if isinstance(s, Const) else bound[s.name] for _, x, s in terms]
                ordered = t.index(keys)[0]
                probe = t.pack(keys, values)
                hit = np.searchsorted(ordered, probe, "right") > np.searchsorted(ordered, probe, "left")
                good &= ~(hit & np.logical_and.reduce([v >= 0 for v in values]))
        if not good.any():
            return []
        head = dict(rule.head.args)
        own = dict(self.program.relations[rule.head.relation].attributes)
        made = [np.full(int(good.sum()), self.numbers(own[c], head[c].value)) if isinstance(head[c], Const) else bound[head[c].name][good] for c in self.program.relations[rule.head.relation].columns]
        if rule.head.relation in self.packed:
            if carried is not None and BITS + carried in bound:
                made.append(bound[BITS + carried][good])
            else:
                places = self.place[own[last]][made[-1]]
                made[-1:] = [places >> 6, np.uint64(1) << (places & 63).astype(np.uint64)]
        # rows derived many times in a round, or known before it, do not wait for its end
        return [self.fresh(rule.head.relation, [made]).arrays] if len(made[0]) > MANY else [made]


def _carrier(program: Program, rule: Rule, heads: set[str]) -> Atom | None:
    """The subgoal of these heads whose last value the head takes as its own last and nothing else reads."""
    if rule.head.relation not in heads or len(program.relations[rule.head.relation].columns) < 2:
        return None
    last = lambda x: dict(x.args).get(program.relations[x.relation].columns[-1])
    name = last(rule.head)
    seen = [t for x in (rule.head, *rule.body) for t in ([t for _, t in x.args] if isinstance(x, Atom) else [x.left, x.right]) if t == name]
    found = [x for x in rule.atoms if x.relation in heads and not x.negated and last(x) == name]
    return found[0] if isinstance(name, Var) and found and len(seen) == 2 else None


def _packed(program: Program, rules: list[Rule], heads: set[str]) -> set[str]:
    """Heads whose last values are kept as bits: rules with helpers carry them from head to head, none has a constant there
    or leaves them out."""
    if not any(h.startswith(HELPER) for h in heads):
        return set()
    carried = {x for r in rules for c in [_carrier(program, r, heads)] if c is not None for x in (r.head.relation, c.relation)}
    whole = lambda x: isinstance(dict(x.args).get(program.relations[x.relation].columns[-1]), Var)
    fit = {h for h in carried if len(program.relations[h].columns) > 1 and all(whole(x) for r in rules for x in (r.head, *r.atoms) if x.relation == h)}
    return {h for h in fit if not h.startswith(HELPER)}


def met_first(program: Program, rules: list[Rule], heads: set[str]) -> tuple[Program, list[Rule], set[str]]:
    """The rules with helper relations where one input and two subgoals of heads meet and one of these gives the head its
    last value: the input and the other are joined to a relation of their own first, without the variables that nothing
    else reads. So new rows of the first meet only what fits both others, and no pair of them again and again."""
    relations, out, more = dict(program.relations), [], set()
    for rule in rules:
        inner = [x for x in rule.atoms if x.relation in heads]
        carrier = _carrier(program, rule, heads) if len(rule.body) == 3 and len(rule.atoms) == 3 and len(inner) == 2 and not any(x.negated for x in rule.atoms) else None
        first = tuple(x for x in rule.atoms if x is not carrier)
        if carrier is None or not first[0].variables & first[1].variables:
            out.append(rule)
            continue
        domains = {t.name: dict(program.relations[x.relation].attributes)[a] for x in first for a, t in x.args if isinstance(t, Var)}
        variables = sorted(domains.keys() & (carrier.variables | rule.head.variables))
        name = f"{HELPER}{len(more)}"
        relations[name] = Relation(name, tuple((v, domains[v]) for v in variables))
        more.add(name)
        helper = Atom(name, tuple((v, Var(v)) for v in variables))
        out += [Rule(helper, first), Rule(rule.head, (helper, carrier), rule.naive, rule.magic)]
    return Program(program.domains, relations, out), out, heads | more


def tagged(program: Program, frames: dict[str, DataFrame], linking: set[str] = frozenset()) -> DataFrame:
    """(r, l0.., s0.., p, q): the rows of all frames, tagged by the relation's place in sorted order. p and q: the first
    value of a linking domain and the others, hashed; values that share a hash count as linked."""
    names = sorted(frames)
    width = max(len(program.relations[n].columns) for n in names)
    texts = {d for d, kind in program.domains.items() if kind == "string"}
    rows = None
    for i, name in enumerate(names):
        cells = [F.lit(i).cast("int").alias("r")]
        kinds = [d in texts for _, d in program.relations[name].attributes]
        columns = program.relations[name].columns
        for k in range(max(width, 2)):
            cells.append((F.col(columns[k]).cast("long") if k < len(columns) and not kinds[k] else F.lit(None).cast("long")).alias(f"l{k}"))
        for k in range(width):
            cells.append((F.col(columns[k]) if k < len(columns) and kinds[k] else F.lit(None).cast("string")).alias(f"s{k}"))
        links = [F.xxhash64(F.lit(d), F.col(c)) for c, d in program.relations[name].attributes if d in linking]
        cells.append((links[0] if links else F.lit(None).cast("long")).alias("p"))
        cells.append((F.array(*links[1:]) if links[1:] else F.lit(None).cast("array<bigint>")).alias("q"))
        part = frames[name].select(*cells)
        rows = part if rows is None else rows.unionByName(part)
    return rows


def loop_table(program: Program, rules: list[Rule], heads: set[str], names: list[str], rows: DataFrame, limit: int) -> DataFrame:
    """(r, l0.., s0..): what the loop adds to its heads, tagged like the rows, and each task's marks.

    names: the relations that the loop reads and its heads, sorted; rows: theirs, tagged, and no rule joins those of
    different partitions. At most `limit` derived rows in a task; beyond, one OVERFLOW row."""
    schema = rows.schema
    width = max(len(program.relations[n].columns) for n in names)
    texts = {d for d, kind in program.domains.items() if kind == "string"}
    wide = max(width, 2)
    # constants of rules are values too
    constants: dict[str, set] = {}
    for rule in rules:
        for atom in (rule.head, *rule.atoms):
            own = dict(program.relations[atom.relation].attributes)
            for a, t in atom.args:
                if isinstance(t, Const):
                    constants.setdefault(own[a], set()).add(t.value)

    def run(batches: Iterator[pa.RecordBatch]) -> Iterator[pa.RecordBatch]:
        held: dict[int, list[pa.Table]] = {}
        for batch in batches:
            part = pa.Table.from_batches([batch])
            tags = batch.column("r").to_numpy()
            for tag in np.unique(tags).tolist():
                held.setdefault(tag, []).append(part.filter(pa.array(tags == tag)))
        raw: dict[str, list[np.ndarray]] = {}
        for i, name in enumerate(names):
            attributes = program.relations[name].attributes
            got = pa.concat_tables(held[i]) if i in held else None
            raw[name] = []
            for k, (_, d) in enumerate(attributes):
                if got is None:
                    raw[name].append(np.zeros(0, dtype=object if d in texts else np.int64))
                else:
                    column = got.column(f"{'s' if d in texts else 'l'}{k}").combine_chunks()
                    raw[name].append(np.array(column.to_pylist(), dtype=object) if d in texts else column.to_numpy(zero_copy_only=False).astype(np.int64))
        decode: dict[str, np.ndarray] = {}
        codes: dict[str, dict] = {}
        numbered: dict[str, list[np.ndarray]] = {n: [None] * len(raw[n]) for n in names}
        for domain in {d for n in names for _, d in program.relations[n].attributes}:
            places = [(n, k) for n in names for k, (_, d) in enumerate(program.relations[n].attributes) if d == domain]
            more = np.array(sorted(constants.get(domain, ())), dtype=object if domain in texts else np.int64)
            every = np.concatenate([*[raw[n][k] for n, k in places], more])
            decode[domain], at = np.unique(every, return_inverse=True)
            codes[domain] = {v: int(np.searchsorted(decode[domain], v)) for v in more.tolist()}
            cut = 0
            for n, k in places:
                numbered[n][k] = at[cut : cut + len(raw[n][k])].astype(np.int64)
                cut += len(raw[n][k])
        sizes = {n: [max(1, len(decode[d])) for _, d in program.relations[n].attributes] for n in names}
        if any(np.prod([float(s) for s in sizes[n]]) > 2.0**62 for n in names):
            yield _marks([(OVERFLOW, 0, 0)], schema)
            return
        tables = {n: _Table(numbered[n], sizes[n]) for n in names}
        for n in names:  # inputs come as they are; rows are met as sets
            every = tuple(range(len(sizes[n])))
            if tables[n].rows and every:
                first = np.unique(tables[n].pack(every, tables[n].columns), return_index=True)[1]
                tables[n] = _Table([c[np.sort(first)] for c in tables[n].columns], sizes[n])
        before = {h: tables[h].rows for h in heads}
        own, inside, every = met_first(program, rules, heads)
        for h in every - heads:
            sizes[h] = [max(1, len(decode[d])) for _, d in own.relations[h].attributes]
            tables[h] = _Table([np.zeros(0, np.int64) for _ in sizes[h]], sizes[h])
        loop = _Loop(own, inside, every, tables, lambda d, v: codes[d].get(v, -1), decode, limit)
        if not loop.run():
            yield _marks([(OVERFLOW, 0, 0)], schema)
            return
        rows = {h: loop.total[h].rows if loop.total[h].bits is None else int(np.bitwise_count(loop.total[h].bits).sum()) for h in heads}
        yield _marks([(COSTS, loop.rounds, loop.applications), *[(COUNT, names.index(h), rows[h] - before[h]) for h in sorted(heads)]], schema)
        for h, columns in loop.results(sorted(heads), before):
            for at in range(0, len(columns[0]), 200_000):
                stop = min(len(columns[0]), at + 200_000)
                cells: dict[str, pa.Array] = {"r": pa.array(np.full(stop - at, names.index(h)), pa.int32())}
                for k in range(wide):
                    cells[f"l{k}"] = pa.nulls(stop - at, pa.int64())
                for k in range(width):
                    cells[f"s{k}"] = pa.nulls(stop - at, pa.string())
                for k, (_, d) in enumerate(program.relations[h].attributes):
                    values = decode[d][columns[k][at:stop]]
                    cells[f"{'s' if d in texts else 'l'}{k}"] = pa.array(values, pa.string() if d in texts else pa.int64())
                yield pa.RecordBatch.from_pydict(cells)

    def _marks(marks: list[tuple[int, int, int]], schema) -> pa.RecordBatch:
        cells = {f.name: pa.nulls(len(marks), pa.string() if f.name[0] == "s" else pa.int64()) for f in schema.fields}
        cells["r"] = pa.array([m[0] for m in marks], pa.int32())
        cells["l0"], cells["l1"] = pa.array([m[1] for m in marks], pa.int64()), pa.array([m[2] for m in marks], pa.int64())
        return pa.RecordBatch.from_pydict(cells)

    shape = ", ".join(f"{f.name} {f.dataType.simpleString()}" for f in schema.fields)
    return rows.mapInArrow(run, shape)


def rows_of(table: DataFrame, program: Program, names: list[str], head: str) -> DataFrame:
    """A head's rows of loop_table, in its own columns."""
    attributes = program.relations[head].attributes
    own = [F.col(f"{'s' if program.domains[d] == 'string' else 'l'}{k}").cast(program.domains[d]).alias(a) for k, (a, d) in enumerate(attributes)]
    return table.filter(F.col("r") == names.index(head)).select(*own)
