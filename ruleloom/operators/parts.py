"""Independent parts of a loop: facts that no rule can bring together, found as connected components of their values.

Domains are left out of the links, most common values first, as long as the subgoals of each rule still hang together by
variables of the others. Then whatever a rule joins lies in one component, and so does what it derives.
"""

from __future__ import annotations

import heapq
from collections.abc import Callable, Iterator
from dataclasses import dataclass

import numpy as np
import pyarrow as pa
from pyspark.sql import Column, DataFrame
from pyspark.sql import functions as F

from ..lang.ast import Atom, Program, Rule, Var
from ..sources.scratch import Written

#: Links that one task joins at once.
LINKS = 4_000_000
#: Rows that a task gets, where its parts allow it; a round of a loop costs by all rows of its task, small tasks have fewer.
TASK_ROWS = 60_000


@dataclass(frozen=True)
class Bridge:
    """Two inputs (relation, linking domain and its attribute) that a rule joins by columns of domains that link nothing:
    their joined rows are links."""

    left: tuple[str, str, str]
    right: tuple[str, str, str]
    on: tuple[tuple[str, str], ...]


def _hangs_together(program: Program, rule: Rule, domains: set[str], heads: set[str], join: Callable[[Atom, Atom], float] | None = None, most: float = 0) -> list[Bridge] | None:
    """Whether the rule's subgoals are linked by variables of these domains; those without any such attribute may be
    given to every part, if no rule derives them. The head links nothing: it has to find its values in one part.

    Inputs whose join has at most `most` rows, by the estimate `join`, may link what is apart: the bridges taken."""
    head = dict(program.relations[rule.head.relation].attributes)
    if not any(isinstance(t, Var) and head[a] in domains for a, t in rule.head.args):
        return None
    groups: list[tuple[set[str], list[Atom]]] = []
    for atom in rule.atoms:
        own = dict(program.relations[atom.relation].attributes)
        if not any(d in domains for d in own.values()):
            if atom.relation in heads:
                return None
            continue
        names = {t.name for a, t in atom.args if isinstance(t, Var) and own[a] in domains}
        if not names:
            return None
        met = [g for g in groups if g[0] & names]
        groups = [g for g in groups if not g[0] & names] + [(names.union(*[g[0] for g in met]), [atom, *[x for g in met for x in g[1]]])]
    bridges: list[Bridge] = []
    while len(groups) > 1 and join is not None:
        inputs = [(k, x) for k, (_, atoms) in enumerate(groups) for x in atoms if x.relation not in heads and not x.negated]
        pairs = [(join(x, y), k, n, i, j) for i, (k, x) in enumerate(inputs) for j, (n, y) in enumerate(inputs) if k < n and shared(x, y)]
        if not pairs or min(pairs)[0] > most:
            break
        _, k, n, i, j = min(pairs)
        x, y = inputs[i][1], inputs[j][1]
        bridges.append(Bridge(*[next((z.relation, d, a) for a, d in program.relations[z.relation].attributes if d in domains and isinstance(dict(z.args).get(a), Var)) for z in (x, y)], tuple(shared(x, y))))
        groups = [g for m, g in enumerate(groups) if m not in (k, n)] + [(groups[k][0] | groups[n][0], groups[k][1] + groups[n][1])]
    return bridges if len(groups) == 1 else None


def shared(x: Atom, y: Atom) -> list[tuple[str, str]]:
    """Attributes of both with the same variable."""
    return [(a, b) for a, s in x.args for b, t in y.args if isinstance(s, Var) and isinstance(t, Var) and s.name == t.name]


def linking_domains(program: Program, rules: list[Rule], heads: set[str], values: dict[str, int], rows: dict[str, int] | None = None, bridges: set[Bridge] | None = None) -> set[str] | None:
    """Domains that link facts; None if rules join facts that share no value. values: about how many each domain has.

    With rows, the sizes of inputs, joins of two inputs that have at most as many rows as all facts may link as well;
    they are put into bridges."""
    names = {r for rule in rules for r in (rule.head.relation, *[a.relation for a in rule.atoms])}
    domains = {d for n in names for _, d in program.relations[n].attributes}

    def size(x: Atom, y: Atom) -> float:
        own = dict(program.relations[x.relation].attributes)
        return float(rows[x.relation]) * rows[y.relation] / max(1, *[values.get(own[a], 1) for a, _ in shared(x, y)])

    found = lambda some: [_hangs_together(program, r, some, heads, size if rows else None, sum(rows.values()) if rows else 0) for r in rules] if some else [None]
    fits = lambda some: None not in found(some)
    if not fits(domains):
        return None
    for d in sorted(domains, key=lambda d: (values.get(d, 0), d)):
        if fits(domains - {d}):
            domains = domains - {d}
    if bridges is not None:
        bridges.update(b for one in found(domains) for b in one)
    return domains


def linked(a: np.ndarray, b: np.ndarray) -> tuple[np.ndarray, np.ndarray]:
    """The values of pairs, each with the least value of its component."""
    values, at = np.unique(np.concatenate([a, b]), return_inverse=True)
    x, y = at[: len(a)], at[len(a) :]
    least = np.arange(len(values))
    while len(x):
        x, y = least[x], least[y]
        apart = x != y
        x, y = x[apart], y[apart]
        np.minimum.at(least, np.maximum(x, y), np.minimum(x, y))
        while True:
            up = least[least]
            if np.array_equal(up, least):
                break
            least = up
    return values, values[least]


def _forest(batches: Iterator[pa.RecordBatch]) -> Iterator[pa.RecordBatch]:
    a, b = np.zeros(0, np.int64), np.zeros(0, np.int64)
    waiting, rows = [], 0

    def joined() -> tuple[np.ndarray, np.ndarray]:
        return linked(np.concatenate([a, *[x for x, _ in waiting]]), np.concatenate([b, *[y for _, y in waiting]]))

    for batch in batches:
        waiting.append((batch.column("a").to_numpy(), batch.column("b").to_numpy()))
        rows += batch.num_rows
        if rows > LINKS:
            a, b = joined()
            waiting, rows = [], 0
    a, b = joined()
    for at in range(0, len(a), 200_000):
        yield pa.RecordBatch.from_pydict({"v": pa.array(a[at : at + 200_000], pa.int64()), "label": pa.array(b[at : at + 200_000], pa.int64())})


def components(pairs: DataFrame) -> DataFrame:
    """(v, label) for the values of pairs (a, b) of numbers: equal labels if and only if pairs connect the values."""
    own = Written(pairs.mapInArrow(_forest, "v long, label long"), "linked")
    if own.df.rdd.getNumPartitions() == 1 and own.rows <= LINKS // 4:
        own = Written(own.df.coalesce(1).select(F.col("v").alias("a"), F.col("label").alias("b")).mapInArrow(_forest, "v long, label long"), "linked")
        return own.df
    tops = Written(own.df.groupBy("v").agg(F.min("label").alias("label"), F.collect_set("label").alias("all")), "linked").df
    more = tops.filter(F.size("all") > 1).select(F.col("label").alias("a"), F.explode("all").alias("b")).filter("a <> b").distinct()
    more = Written(more, "links")
    tops = tops.select("v", "label")
    if not more.rows:
        return tops
    upper = more.df.coalesce(1) if more.rows <= LINKS else more.df.coalesce(max(1, more.df.rdd.getNumPartitions() // 2))
    top = Written(upper.mapInArrow(_forest, "v long, label long"), "linked").df if more.rows <= LINKS else components(upper)
    return tops.join(top.select(F.col("v").alias("label"), F.col("label").alias("_top")), "label", "left").select("v", F.coalesce("_top", "label").alias("label"))


def dealt(rows: DataFrame, links: DataFrame, total: int, most: int) -> DataFrame | None:
    """Rows dealt to tasks so that each part is in one; None if a part has more rows than most.

    rows: with `p`, one linking value, or null where every task gets the row. links: pairs (a, b) of such values."""
    label = F.coalesce("label", "p")
    named = rows.filter("p IS NOT NULL").join(components(links).withColumnRenamed("v", "p"), "p", "left").withColumn("label", label)
    named = Written(named, "labelled").df
    tasks = max(1, -(-total // TASK_ROWS))
    sizes = named.groupBy("label").agg(F.count(F.lit(1)).alias("n"))
    large = sizes.filter(F.col("n") > min(most, max(1, total // (tasks * 16)))).collect()
    if any(r.n > most for r in large):
        return None
    loads = [(0, k) for k in range(tasks)]
    home: dict[int, int] = {}
    for r in sorted(large, key=lambda r: -r.n):
        load, k = heapq.heappop(loads)
        home[r.label] = k
        heapq.heappush(loads, (load + r.n, k))
    spread = F.pmod(F.hash("label"), F.lit(tasks)).cast("int")
    task: Column = spread
    if home:
        known = F.create_map(*[F.lit(x) for pair in home.items() for x in pair])
        task = F.coalesce(known[F.col("label")], spread).cast("int")
    placed = named.withColumn("task", task).drop("label")
    shared = rows.filter("p IS NULL").withColumn("task", F.explode(F.sequence(F.lit(0), F.lit(tasks - 1)))).select(*placed.columns)
    return placed.unionByName(shared).repartitionById(tasks, F.col("task")).drop("p", "task")
