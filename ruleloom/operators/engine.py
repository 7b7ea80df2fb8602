"""Evaluates rule programs on DataFrames, stratum by stratum, to the least fixed point.

A relation is a list of written generations. A rule remembers how many generations of each subgoal it has read; what
came since is that subgoal's delta. So any schedule, flat rounds or nested loops, meets each pair of old and new rows in
exactly one version of a rule.

Generations are written in buckets of the attribute that most joins use (plans/assignment.py), inputs of recursive rules
too. A round's exchanges then move what the round derives, not the totals: deltas meet totals bucket by bucket, new rows
are told from known ones bucket by bucket, and a large relation that joins also meet by another attribute gets a second
copy in buckets of that one, kept up with the deltas.
"""

from __future__ import annotations

import threading
import time
from collections.abc import Iterator
from concurrent.futures import ThreadPoolExecutor
from contextlib import contextmanager
from dataclasses import dataclass, field

from pyspark.sql import DataFrame, SparkSession
from pyspark.sql import functions as F

from ..lang.ast import Atom, Program, Rule, RuleError
from ..lang.parser import parse_atom, parse_program
from ..plans import algebra
from ..plans.assignment import assign_partitioning
from ..plans.magic import magic, seed_of
from ..plans.strata import Loop, Stratum, flat, nest, prune, stratify
from ..sources.scratch import Written, broadcast_limit
from . import parts
from .local_rounds import COSTS, COUNT, OVERFLOW, loop_table, rows_of, tagged


@dataclass
class Options:
    """mode: seminaive or naive; loop: flat or nested (fewer outer rounds, but each round is a job: flat is faster unless
    rules are costly); passes: names in algebra.PASSES and algebra.WHOLE."""

    mode: str = "seminaive"
    loop: str = "flat"
    magic: str = "nonrecursive"
    passes: frozenset[str] = frozenset([*algebra.PASSES, *algebra.WHOLE])
    #: Rows of one relation beyond which evaluation stops with an error; None: no guard.
    max_rows: int | None = None
    #: Generations from which a relation is written anew as one.
    compact_after: int = 8
    #: Rows from which a relation is also kept in buckets of other attributes that joins meet it by.
    index_rows: int = 5_000_000
    #: Rows of all relations of a loop, or of each of its independent parts, up to which its rounds run inside one task,
    #: and how many times as many it may derive there; 0: each round is a job. Only semi-naive flat loops with all passes
    #: do.
    local_rows: int = 1_000_000
    local_growth: int = 8
    #: Keeps the physical plan of each application in Engine.plans.
    trace: bool = False
    #: Called with (relation, seconds, rows so far) after each application of a head's rules.
    watch: object = None


#: Rows of a delta in one bucket up to which a join builds a hash table of it and streams the total past it, unsorted.
HASHED_DELTA = 1_000_000


@contextmanager
def co_located(spark: SparkSession) -> Iterator[None]:
    """Joins on several columns may use buckets of one of them; what a task hashes stays small. Settings come back."""
    names = {"spark.sql.requireAllClusterKeysForCoPartition": "false", "spark.sql.adaptive.maxShuffledHashJoinLocalMapThreshold": "67108864"}
    before = {k: spark.conf.get(k) for k in names}
    for k, v in names.items():
        spark.conf.set(k, v)
    try:
        yield
    finally:
        for k, v in before.items():
            spark.conf.set(k, v)


@dataclass
class Stats:
    rounds: int = 0
    applications: int = 0
    seconds: float = 0.0
    hoisted: int = 0
    shared: int = 0
    freed: int = 0
    indexed: int = 0
    #: Loops whose rounds ran inside one task, or one for each part.
    local: int = 0
    rule_seconds: dict[str, float] = field(default_factory=dict)
    rows: dict[str, int] = field(default_factory=dict)
    operations: dict[str, int] = field(default_factory=dict)


class _Part:
    """One generation, or several as one: rows, and the table for each key; inputs that no loop reads are plain."""

    def __init__(self, rows: int, tables: dict[str, Written], plain: DataFrame | None = None):
        self.rows, self.tables, self.plain = rows, tables, plain

    def frame(self, by: str | None, key: str) -> DataFrame:
        return self.plain if self.plain is not None else self.tables.get(by, self.tables[key]).df

    def drop(self) -> None:
        for w in self.tables.values():
            w.drop()


class _Relation:
    def __init__(self, name: str, schema: str, spark: SparkSession, key: str):
        self.name, self.key = name, key
        self.empty = spark.createDataFrame([], schema)
        self.parts: list[_Part] = []
        #: Number of generations that the first part stands for, once compacted.
        self.base = 0
        self.extra: list[str] = []
        self.lock = threading.Lock()

    @property
    def version(self) -> int:
        return self.base + len(self.parts)

    @property
    def rows(self) -> int:
        return sum(p.rows for p in self.parts)

    def slice(self, lo: int, hi: int, by: str | None = None) -> DataFrame | None:
        """Generations lo to hi - 1; a compacted part counts as its last generation."""
        frames = [p.frame(by, self.key) for i, p in enumerate(self.parts) if lo <= self.base + i < hi]
        if not frames:
            return None
        out = frames[0]
        for df in frames[1:]:
            out = out.unionByName(df)
        return out

    def total(self, by: str | None = None) -> DataFrame:
        got = self.slice(0, self.version, by)
        return self.empty if got is None else got

    def values(self, attributes: frozenset[str]) -> float:
        """About how many combinations of these attributes occur."""
        out = 1.0
        for a in attributes:
            out *= max([p.tables[self.key].distinct.get(a, 1) for p in self.parts if p.tables] or [1])
        return max(1.0, min(out, float(self.rows)))

    def place(self) -> None:
        """Rows that are not in buckets yet, written once in those of the key."""
        if any(p.plain is not None for p in self.parts):
            table = Written(self.total(), self.name, bucket_by=self.key, distinct=True)
            self.base += len(self.parts) - 1
            self.parts = [_Part(table.rows, {self.key: table})]

    def append(self, table: Written) -> None:
        self.parts.append(_Part(table.rows, {self.key: table} | {a: Written(table.df, self.name, bucket_by=a) for a in self.extra}))

    def index(self, by: str) -> bool:
        """Keeps all generations, those to come too, in buckets of this attribute as well; whether that is new."""
        with self.lock:
            if by == self.key or by in self.extra:
                return False
            for p in self.parts:
                p.tables[by] = Written(p.tables[self.key].df, self.name, bucket_by=by)
            self.extra.append(by)
            return True

    def compact(self, read: int) -> None:
        """Writes generations below `read`, which every rule has seen, as one."""
        n = read - self.base
        if n > 1:
            old = self.parts[:n]
            tables = {k: Written(self.slice(0, read, k), self.name, bucket_by=k, distinct=k == self.key, placed=True) for k in (self.key, *self.extra)}
            self.parts = [_Part(tables[self.key].rows, tables), *self.parts[n:]]
            self.base += n - 1
            for p in old:
                p.drop()

    def finish(self, most: int) -> None:
        """No rule adds rows any more: few tables stay, in buckets of the key."""
        for p in self.parts:
            for a in self.extra:
                p.tables.pop(a).drop()
        self.extra = []
        if len(self.parts) > most and all(p.tables for p in self.parts):
            self.compact(self.version)


class Result(dict):
    """Relations by name; stats tells what evaluation took."""

    def __init__(self, relations: dict[str, DataFrame], stats: Stats, program: Program):
        super().__init__(relations)
        self.stats, self.program = stats, program


class Engine:
    def __init__(self, spark: SparkSession, program: Program | str, options: Options | None = None):
        self.spark = spark
        self.program = parse_program(program) if isinstance(program, str) else program
        self.options = options or Options()
        #: (head, physical plan, names of the tables that hold its deltas) of each application, with Options.trace.
        self.plans: list[tuple[str, str, set[str]]] = []

    def run(self, inputs: dict[str, DataFrame], keep: set[str] | None = None) -> Result:
        """All output relations (and those in keep) for the inputs, columns by attribute name."""
        with co_located(self.spark):
            return self._run(inputs, keep)

    def _run(self, inputs: dict[str, DataFrame], keep: set[str] | None) -> Result:
        program = self.program
        if keep:
            relations = {n: type(r)(r.name, r.attributes, "output" if n in keep and r.role != "input" else r.role) for n, r in program.relations.items()}
            program = Program(program.domains, relations, program.rules)
        program = algebra.apart(prune(program))
        self.stats = Stats()
        start = time.time()
        self.state: dict[str, _Relation] = {}
        used = {a.relation for r in program.rules for a in (r.head, *r.atoms)} | program.outputs()
        derived = program.derived()
        heavy = {name: 100.0 if name in derived else 1.0 for name in program.relations}
        self.keys, _ = assign_partitioning(program, heavy)
        for name in used:
            relation = program.relations[name]
            schema = ", ".join(f"{a} {program.domains[d]}" for a, d in relation.attributes)
            self.state[name] = _Relation(name, schema, self.spark, self.keys.get(name, relation.columns[0]))
            if name not in derived:
                if name not in inputs:
                    raise RuleError(f"no rows given for {name}")
                df = inputs[name]
                missing = set(relation.columns) - set(df.columns)
                if missing:
                    raise RuleError(f"{name} lacks {sorted(missing)}")
                df = df.selectExpr(*[f"cast(`{a}` as {program.domains[d]}) as `{a}`" for a, d in relation.attributes])
                self.state[name].parts.append(_Part(-1, {}, df))
        self.ready: dict[algebra.Node, DataFrame] = {}
        self.seen: dict[tuple[Rule, int], int] = {}
        self.trees: list[algebra.Node] = []
        strata = stratify(program)
        for i, stratum in enumerate(strata):
            self._stratum(program, stratum)
            if "liveness" in self.options.passes:
                later = {a.relation for s in strata[i + 1 :] for r in s.base + s.recursive for a in r.atoms} | program.outputs()
                for name in program.derived() & set(self.state) - later:
                    if any(name in s.relations for s in strata[: i + 1]):
                        for p in self.state.pop(name).parts:
                            p.drop()
                        self.stats.freed += 1
        self.stats.seconds = time.time() - start
        self.stats.operations = algebra.operation_counts(list(dict.fromkeys(self.trees)))
        out = {}
        for name in program.outputs():
            out[name] = self.state[name].total() if name in self.state else None
            self.stats.rows[name] = self.state[name].rows
        return Result(out, self.stats, program)

    # --- one stratum

    def _stratum(self, program: Program, stratum: Stratum) -> None:
        if "gvn" in self.options.passes:
            self._share(program, stratum.base)
        for name in stratum.relations:
            self._apply(program, [r for r in stratum.base if r.head.relation == name], stratum)
        if stratum.recursive:
            read = {a.relation for r in stratum.recursive for a in r.atoms}
            if self._in_one_task(program, stratum, read):
                return
            self._rekey(program, stratum, read)
            self._side_by_side(lambda name: self.state[name].place(), sorted(read))
            loop = nest(stratum) if self.options.loop == "nested" else flat(stratum)
            if "licm" in self.options.passes:
                self._hoist(program, stratum)
            self._loop(program, loop, stratum)
        for name in stratum.relations:
            self.state[name].finish(self.options.compact_after // 2)

    def _in_one_task(self, program: Program, stratum: Stratum, read: set[str]) -> bool:
        """Runs the loop's rounds inside one task if its relations are small, or inside tasks that have whole independent
        parts of it; whether that was done."""
        options = self.options
        if not options.local_rows or options.mode != "seminaive" or options.loop != "flat" or options.passes != Options().passes or options.trace or any(r.naive for r in stratum.recursive):
            return False
        names = sorted(read | stratum.relations)
        frames = {name: self.state[name].total() for name in names}
        known = sum(p.rows for name in names for p in self.state[name].parts if p.rows > 0)
        unknown = [name for name in names if any(p.rows < 0 for p in self.state[name].parts)]
        total = known + sum(frames[name].count() for name in unknown)
        began = time.time()
        rows = tagged(program, frames).drop("p", "q").repartition(1) if total <= options.local_rows else self._in_parts(program, stratum, frames, total)
        if rows is None:
            return False
        made = Written(loop_table(program, stratum.recursive, stratum.relations, names, rows, options.local_rows * options.local_growth), "loop")
        marks = made.df.filter("r < 0").select("r", "l0", "l1").collect()
        if any(m.r == OVERFLOW for m in marks):
            made.drop()
            return False
        self.stats.local += 1
        costs = [m for m in marks if m.r == COSTS]
        self.stats.rounds += max(m.l0 for m in costs)
        self.stats.applications += max(m.l1 for m in costs)
        for name in sorted(stratum.relations):
            n = sum(m.l1 for m in marks if m.r == COUNT and names[m.l0] == name)
            if n:
                self.state[name].parts.append(_Part(n, {}, rows_of(made.df, program, names, name)))
            self.stats.rule_seconds[name] = self.stats.rule_seconds.get(name, 0.0) + time.time() - began
            if options.watch:
                options.watch(name, time.time() - began, self.state[name])
            if options.max_rows is not None and self.state[name].rows > options.max_rows:
                raise RuleError(f"{name} has passed {options.max_rows} rows")
        for r in stratum.recursive:
            self.trees += [algebra.optimise(algebra.to_ra(program, r, v, self._fanout), set(options.passes)) for v in self._versions(r, stratum)]
        return True

    def _in_parts(self, program: Program, stratum: Stratum, frames: dict[str, DataFrame], total: int) -> DataFrame | None:
        """Tagged rows of a loop, each independent part in one task; None if there are no parts small enough for one."""
        values: dict[str, int] = {}
        sizes: dict[str, int] = {}
        for name, df in frames.items():
            sizes[name], *seen = df.agg(F.count(F.lit(1)), *[F.approx_count_distinct(c) for c in df.columns]).first()
            for (_, d), n in zip(program.relations[name].attributes, seen, strict=True):
                values[d] = max(values.get(d, 0), n)
        bridges: set[parts.Bridge] = set()
        linking = parts.linking_domains(program, stratum.recursive, stratum.relations, values, sizes, bridges)
        if not linking:
            return None
        rows = Written(tagged(program, frames, linking), "tagged").df
        links = rows.filter("q IS NOT NULL").select(F.col("p").alias("a"), F.explode("q").alias("b")).filter("a <> b")
        for bridge in sorted(bridges, key=repr):
            sides = []
            for side, (relation, domain, attribute) in enumerate((bridge.left, bridge.right)):
                keys = [F.col(on[side]).alias(f"k{i}") for i, on in enumerate(bridge.on)]
                sides.append(frames[relation].select(*keys, F.xxhash64(F.lit(domain), F.col(attribute)).alias("ab"[side])).distinct())
            links = links.unionByName(sides[0].join(sides[1], [f"k{i}" for i in range(len(bridge.on))]).select("a", "b"))
        return parts.dealt(rows.drop("q"), links, total, self.options.local_rows)

    def _rekey(self, program: Program, stratum: Stratum, read: set[str]) -> None:
        """Keys of what the loop reads and has no rows in buckets yet, by the votes of the loop's rules alone; domains
        with fewer values than buckets make poor keys."""
        buckets = int(self.spark.conf.get("spark.sql.shuffle.partitions"))
        values: dict[str, float] = {}
        for name in read:
            for p in self.state[name].parts:
                for a, d in program.relations[name].attributes:
                    if p.tables:
                        values[d] = max(values.get(d, 0), p.tables[self.state[name].key].distinct.get(a, 0))
        weight = {name: 100.0 if name in stratum.relations else 1.0 for name in program.relations}
        keys, _ = assign_partitioning(program.with_rules(stratum.recursive), weight, values, 16.0 * buckets)
        for name, key in keys.items():
            if name in self.state and not any(p.tables for p in self.state[name].parts):
                self.state[name].key = key

    def _share(self, program: Program, rules: list[Rule]) -> None:
        """Joins that several base rules of a stratum have in common are computed once."""
        trees = [algebra.optimise(algebra.to_ra(program, r, None, self._fanout), set(self.options.passes)) for r in rules]
        common = algebra.shared(trees)
        inner = {n for m in common for c in m.children for n in algebra.walk(c)}
        for node in common - inner:
            self.ready[node] = Written(algebra.lower(node, self._scan_all, self.ready), "shared").df
            self.stats.shared += 1

    def _hoist(self, program: Program, stratum: Stratum) -> None:
        changing = set(stratum.relations)
        trees = []
        for r in stratum.recursive:
            for versions in self._versions(r, stratum):
                trees.append(algebra.optimise(algebra.to_ra(program, r, versions, self._fanout), set(self.options.passes)))
        for node in set().union(*(algebra.invariants(t, changing) for t in trees)):
            if node not in self.ready:
                self.ready[node] = Written(algebra.lower(node, self._scan_all, self.ready), "hoisted").df
                self.stats.hoisted += 1

    def _fanout(self, relation: str, bound: frozenset[str]) -> float:
        """Rows of the relation that meet one binding of the attributes; without counts, fewer the more are bound."""
        state = self.state.get(relation)
        if state is None or any(p.plain is not None for p in state.parts):
            return 1e6 / 1e3 ** len(bound)
        return state.rows / state.values(bound)

    def _choose(self, scan: algebra.Scan, joined: list[str]) -> str | None:
        """The buckets that a join reads a scan by; a large total that is met by another attribute is kept in its
        buckets from now on."""
        state = self.state[scan.relation]
        if scan.version == "delta" or state.key in joined or any(p.plain is not None for p in state.parts):
            return state.key if state.key in joined else None
        held = [a for a in joined if a in state.extra]
        if not held and state.rows >= self.options.index_rows:
            best = max(joined, key=lambda a: (state.values(frozenset([a])), a))
            if state.index(best):
                self.stats.indexed += 1
            held = [best]
        return held[0] if held else None

    def _scan_all(self, scan: algebra.Scan) -> DataFrame:
        return self.state[scan.relation].total()

    def _loop(self, program: Program, loop: Loop, stratum: Stratum) -> bool:
        """Whether anything was new."""
        any_new = False
        while True:
            self.stats.rounds += 1
            new = False
            direct: dict[str, list[Rule]] = {}
            for part in loop.parts:
                if isinstance(part, Loop):
                    new |= self._loop(program, part, stratum)
                else:
                    direct.setdefault(part.head.relation, []).append(part)
            # heads of a round read what the round started with, so their jobs run side by side
            for rules, found in zip(direct.values(), self._side_by_side(lambda rules: self._derive(program, rules, stratum), list(direct.values())), strict=True):
                new |= self._commit(rules, found, stratum)
            any_new |= new
            if not new:
                return any_new

    def _versions(self, rule: Rule, stratum: Stratum) -> list[dict[int, str]]:
        inside = [i for i, a in enumerate(rule.atoms) if not a.negated and a.relation in stratum.relations]
        if not inside:
            return [{}]
        if self.options.mode == "naive" or rule.naive:
            return [{}]
        return [{j: "delta" if j == i else "all" if j < i else "old" for j in inside} for i in inside]

    def _side_by_side(self, f, items: list) -> list:
        if len(items) < 2:
            return [f(x) for x in items]
        with ThreadPoolExecutor(len(items)) as pool:
            return list(pool.map(f, items))

    def _apply(self, program: Program, rules: list[Rule], stratum: Stratum) -> bool:
        """Applies rules of one head to what is new for them; whether the head has grown."""
        return bool(rules) and self._commit(rules, self._derive(program, rules, stratum), stratum)

    def _derive(self, program: Program, rules: list[Rule], stratum: Stratum) -> _Derived | None:
        """New rows of the rules' head, written; changes nothing."""
        head = self.state[rules[0].head.relation]
        frames, trees = [], []
        began = time.time()
        marks = []
        deltas: set[str] = set()
        for r in rules:
            inside = [i for i, a in enumerate(r.atoms) if not a.negated and a.relation in stratum.relations]
            last = {i: self.seen.get((r, i), 0) for i in inside}
            now = {i: self.state[r.atoms[i].relation].version for i in inside}
            if inside and all(last[i] == now[i] for i in inside):
                continue
            for versions in self._versions(r, stratum):
                changed = next((i for i, v in versions.items() if v == "delta"), None)
                if changed is not None and last[changed] == now[changed]:
                    continue
                if any(v == "old" and not last[i] for i, v in versions.items()):
                    continue

                def scan(s: algebra.Scan, last=last, now=now) -> DataFrame:
                    state = self.state[s.relation]
                    lo, hi = {"delta": (last.get(s.subgoal, 0), state.version), "old": (0, last.get(s.subgoal, 0))}.get(s.version, (0, state.version))
                    hi = min(hi, now.get(s.subgoal, hi))
                    got = state.slice(lo, hi, s.by)
                    if got is None:
                        return state.empty
                    if s.version != "delta":
                        return got
                    new = [p for i, p in enumerate(state.parts) if lo <= state.base + i < hi]
                    deltas.update(w.name for p in new for w in p.tables.values())
                    return self._hashed(got, sum(p.rows for p in new))

                tree = algebra.optimise(algebra.to_ra(program, r, versions, self._fanout), set(self.options.passes))
                trees.append(tree)
                placed = algebra.placed(tree, self._choose, set(self.ready))
                frames.append(algebra.lower(placed, scan, self.ready).select(*program.relations[r.head.relation].columns))
            marks += [((r, i), now[i]) for i in inside]
        if not frames:
            return None
        out = frames[0]
        for df in frames[1:]:
            out = out.unionByName(df)
        buckets = int(self.spark.conf.get("spark.sql.shuffle.partitions"))
        out = out.distinct().repartition(buckets, head.key)
        if head.rows:
            # an outer join: an anti join would be pushed below the exchange, and both its sides exchanged again
            known = head.total()
            known = known.select(*[F.col(c).alias(f"_known{i}") for i, c in enumerate(out.columns)])
            same = [F.col(c) == F.col(f"_known{i}") for i, c in enumerate(out.columns)]
            out = out.join(known, same, "left").filter("_known0 IS NULL").drop(*known.columns)
        if self.options.trace:
            self.plans.append((rules[0].head.relation, out._jdf.queryExecution().executedPlan().toString(), deltas))
        new = Written(out, rules[0].head.relation, bucket_by=head.key, distinct=True, placed=True)
        return _Derived(new, marks, trees, time.time() - began)

    def _hashed(self, delta: DataFrame, rows: int) -> DataFrame:
        """A delta too large to broadcast but not for a hash table of each bucket says so, or totals would be sorted."""
        limit = broadcast_limit(self.spark)
        buckets = int(self.spark.conf.get("spark.sql.shuffle.partitions"))
        large = rows * 8 * len(delta.columns) > limit and rows <= HASHED_DELTA * buckets
        return delta.hint("shuffle_hash") if large else delta

    def _commit(self, rules: list[Rule], found: _Derived | None, stratum: Stratum) -> bool:
        if found is None:
            return False
        name = rules[0].head.relation
        head, new = self.state[name], found.table
        self.seen.update(found.marks)
        self.trees += found.trees
        self.stats.applications += len(found.trees)
        self.stats.rule_seconds[name] = self.stats.rule_seconds.get(name, 0.0) + found.seconds
        if not new.rows:
            new.drop()
            return False
        head.append(new)
        if self.options.watch:
            self.options.watch(name, found.seconds, head)
        if self.options.max_rows is not None and head.rows > self.options.max_rows:
            raise RuleError(f"{name} has passed {self.options.max_rows} rows")
        if len(head.parts) > self.options.compact_after:
            readers = [(r, i) for r in stratum.recursive for i, a in enumerate(r.atoms) if a.relation == name and not a.negated]
            head.compact(min((self.seen.get(k, 0) for k in readers), default=head.version))
        return True


@dataclass
class _Derived:
    table: Written
    marks: list[tuple[tuple[Rule, int], int]]
    trees: list[algebra.Node]
    seconds: float


def solve(spark: SparkSession, program: Program | str, inputs: dict[str, DataFrame], options: Options | None = None, keep: set[str] | None = None) -> Result:
    return Engine(spark, program, options).run(inputs, keep)


def ask(spark: SparkSession, program: Program | str, inputs: dict[str, DataFrame], question: str | Atom, policy: str = "nonrecursive", options: Options | None = None) -> DataFrame:
    """Rows of the asked relation that fit the constants of the question.

    policy all specialises recursive relations too, nonrecursive others alone, off computes everything and looks up.
    """
    program = parse_program(program) if isinstance(program, str) else program
    question = parse_atom(question) if isinstance(question, str) else question
    special, answer = magic(program, question, policy)
    inputs = dict(inputs)
    if answer != question.relation:
        name, row = seed_of(program, question)
        relation = special.relations[name]
        inputs[name] = spark.createDataFrame([row], ", ".join(f"{a} {special.domains[d]}" for a, d in relation.attributes))
    got = solve(spark, special, inputs, options, keep={answer})[answer]
    for a, t in question.args:
        if hasattr(t, "value"):
            got = got.filter(got[a] == t.value)
    return got
