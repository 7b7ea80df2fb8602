"""Rule programs: relations with named attributes, rules over them, comparisons and stratified negation."""

from __future__ import annotations

from dataclasses import dataclass, field, replace


@dataclass(frozen=True)
class Var:
    name: str


@dataclass(frozen=True)
class Const:
    value: int | str


Term = Var | Const


@dataclass(frozen=True)
class Atom:
    """A subgoal or head; attributes that are not named are don't-cares."""

    relation: str
    args: tuple[tuple[str, Term], ...]
    negated: bool = False

    @property
    def variables(self) -> set[str]:
        return {t.name for _, t in self.args if isinstance(t, Var)}

    def __str__(self) -> str:
        shown = ", ".join(f"{a}={t.name if isinstance(t, Var) else repr(t.value)}" for a, t in self.args)
        return f"{'not ' if self.negated else ''}{self.relation}({shown})"


@dataclass(frozen=True)
class Compare:
    left: Term
    op: str
    right: Term

    @property
    def variables(self) -> set[str]:
        return {t.name for t in (self.left, self.right) if isinstance(t, Var)}

    def __str__(self) -> str:
        show = lambda t: t.name if isinstance(t, Var) else repr(t.value)
        return f"{show(self.left)} {self.op} {show(self.right)}"


@dataclass(frozen=True)
class Rule:
    head: Atom
    body: tuple[Atom | Compare, ...]
    naive: bool = False
    magic: bool = True

    @property
    def atoms(self) -> list[Atom]:
        return [x for x in self.body if isinstance(x, Atom)]

    @property
    def compares(self) -> list[Compare]:
        return [x for x in self.body if isinstance(x, Compare)]

    def __str__(self) -> str:
        return f"{self.head} <- {' & '.join(map(str, self.body))}"


@dataclass(frozen=True)
class Relation:
    """attributes: (name, domain); role: input, output or internal."""

    name: str
    attributes: tuple[tuple[str, str], ...]
    role: str = "internal"

    @property
    def columns(self) -> list[str]:
        return [a for a, _ in self.attributes]


@dataclass
class Program:
    domains: dict[str, str] = field(default_factory=dict)
    relations: dict[str, Relation] = field(default_factory=dict)
    rules: list[Rule] = field(default_factory=list)

    def outputs(self) -> set[str]:
        return {r.name for r in self.relations.values() if r.role == "output"}

    def derived(self) -> set[str]:
        return {r.head.relation for r in self.rules}

    def size(self) -> dict[str, int]:
        """Measure: rules, relations and text lines of the program."""
        return {"rules": len(self.rules), "relations": len(self.relations), "lines": len(self.rules) + len(self.relations)}

    def with_rules(self, rules: list[Rule]) -> Program:
        return Program(dict(self.domains), dict(self.relations), list(rules))

    def __add__(self, other: Program) -> Program:
        """Both programs; a relation that one derives is no longer the other's input."""
        out = Program({**self.domains, **other.domains}, {**self.relations, **other.relations}, self.rules + other.rules)
        for name, relation in out.relations.items():
            roles = {p.relations[name].role for p in (self, other) if name in p.relations}
            if "input" in roles and name in out.derived():
                out.relations[name] = replace(relation, role="internal" if "output" not in roles else "output")
        return out


class RuleError(ValueError):
    """A program that can't be evaluated; the message names the rule."""
